"""Token ids in training order: a keyed permutation gives every sequence a slot, shards have a fixed stride.

A balanced Feistel network over the least even number of bits that holds all slots, with cycle walking
(results beyond the last slot are permuted again), is a bijection of 0 .. n-1 that needs no sort and no
table. Slots are dealt by range, whole shards to a partition; a shard is one block of rows of equal
width, so that slot s is found at byte (s mod per_shard) * stride of shard s div per_shard, and a
reader can stop and resume at any slot.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from orbitguard.llm.common import broadcast_if_small, checkpointed, shuffle_partitions, tabled
from orbitguard.plans.iterate import running_sum_by

ROUNDS = 6
#: Rows up to which their places (16 bytes each) are broadcast; beyond it the join shuffles.
BROADCAST_ROWS = 2_000_000


def feistel(x: np.ndarray, n: int, key: int) -> np.ndarray:
    """The image of each x (0 <= x < n) under a permutation of 0 .. n-1 that the key chooses."""
    half = max(1, ((n - 1).bit_length() + 1) // 2)
    mask, shift = np.uint64((1 << half) - 1), np.uint64(half)

    def once(v: np.ndarray) -> np.ndarray:
        left, right = v >> shift, v & mask
        for r in range(ROUNDS):
            m = right + np.uint64((key * 0x9E3779B97F4A7C15 + (r + 1) * 0xD1B54A32D192ED03) & (2**64 - 1))
            m = (m ^ (m >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            m = (m ^ (m >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            left, right = right, left ^ ((m ^ (m >> np.uint64(31))) & mask)
        return left << shift | right

    out = once(x.astype(np.uint64))
    while len(far := np.flatnonzero(out >= np.uint64(n))):
        out[far] = once(out[far])
    return out.astype(np.int64)


def slot_of(index: Column, n: int, key: int) -> Column:
    @F.pandas_udf("long")
    def slots(x: pd.Series) -> pd.Series:
        return pd.Series(feistel(x.to_numpy(), n, key))

    return slots(index)


def numbered(rows: DataFrame) -> tuple[DataFrame, int]:
    """rows (doc_id, piece, length, ids), written to the shared folder, with a dense column index, and how many there are.

    The index is the place in the order of id, piece, length and ids, so it is a function of the data alone, however the table is split
    or read; rows that agree in all of that are interchangeable. Only keys are sorted, by range at every size; the ids themselves stay where they are
    unless there are more rows than a broadcast may have.
    """
    rows = tabled(rows.withColumn("_row", F.monotonically_increasing_id()), "sequences", compression="zstd")
    keys = rows.select("doc_id", "piece", "length", F.xxhash64("ids").alias("h"), "_row")
    placed = running_sum_by(keys, [], [F.col("doc_id").asc_nulls_first(), "piece", "length", "h", "_row"], F.lit(1).cast("long"), "index", window_rows=0)
    placed = checkpointed(placed.select("_row", "index"))
    total = placed.count()
    return rows.join(broadcast_if_small(placed, BROADCAST_ROWS, total), "_row").drop("_row"), total


def materialise(sequences: DataFrame, path: str, width: int, per_shard: int = 256, key: int = 20240229, pad_id: int = 0, id_bytes: int = 4) -> int:
    """Writes sequences (doc_id, piece, length, ids of id_bytes bytes each) as Parquet rows of one shard each; returns their number.

    Columns: shard, first_slot, n, data (n rows of width ids of id_bytes bytes each, padded with pad_id), doc_ids, pieces, lengths. An
    empty table writes no shard. A retried task writes the same shards, and another split of the input the same order, since slots depend
    on the data and the key alone. A document may have any number of sequences; none may be longer than width.
    """
    rows, total = numbered(sequences.select("doc_id", "piece", "length", "ids"))
    spark = sequences.sparkSession
    shards = -(-total // per_shard)
    parts = max(1, min(shards, shuffle_partitions(spark)))
    kind = {2: "<u2", 4: "<u4"}[id_bytes]
    placed = rows.withColumn("slot", slot_of(F.col("index"), total, key)).withColumn("shard", F.expr(f"slot div {per_shard}"))
    placed = placed.select("slot", "shard", "doc_id", "piece", "length", "ids")
    dealt = placed.repartitionById(parts, (F.col("shard") * parts / F.lit(max(1, shards))).cast("int")).sortWithinPartitions("slot")

    def blocks(slot, shard, doc, piece, length, rows) -> pa.RecordBatch:
        """Whole shards, in order of slot."""
        first = np.flatnonzero(np.diff(shard, prepend=-1))
        last = np.append(first[1:], len(slot))
        if len(slot) and (np.diff(slot) != 1).any() and not (np.diff(slot)[np.diff(shard) == 0] == 1).all():
            raise ValueError("slots are not dense")
        spans = list(zip(first.tolist(), last.tolist()))
        cols = [pa.array(shard[first]), pa.array(slot[first]), pa.array(last - first), pa.array([rows[a:b].tobytes() for a, b in spans], pa.binary())]
        cols += [pa.array([x[a:b] for a, b in spans], t) for x, t in ((doc, pa.list_(pa.int64())), (piece, pa.list_(pa.int32())), (length, pa.list_(pa.int64())))]
        return pa.RecordBatch.from_arrays(cols, names=["shard", "first_slot", "n", "data", "doc_ids", "pieces", "lengths"])

    def shard_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            slot, shard, doc, piece, length = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(5))
            if length.max() > width:
                raise ValueError("a sequence is longer than a row")
            rows = np.full((len(slot), width), pad_id, kind)
            rows[np.arange(width) < length[:, None]] = np.frombuffer(b"".join(batch.column(5).to_pylist()), kind)
            held.append((slot, shard, doc, piece, length, rows))
            if shard[-1] != held[0][1][0]:
                cols = [np.concatenate(c) for c in zip(*held)]
                stop = int(np.searchsorted(cols[1], cols[1][-1]))  # the last shard may go on
                yield blocks(*(c[:stop] for c in cols))
                held = [tuple(c[stop:] for c in cols)]
        if held:
            yield blocks(*(np.concatenate(c) for c in zip(*held)))

    schema = "shard long, first_slot long, n long, data binary, doc_ids array<long>, pieces array<int>, lengths array<long>"
    dealt.mapInArrow(shard_rows, schema).write.mode("overwrite").options(compression="zstd", **{"parquet.block.size": 16 << 20}).parquet(path)
    return total


def read_slots(spark: SparkSession, path: str, width: int, id_bytes: int = 4, first: int = 0, count: int | None = None, with_ids: bool = True) -> DataFrame:
    """The sequences of slots first .. first + count - 1 (or all), cut from the shards: slot, shard, byte_offset, doc_id, piece, length,
    ids_crc32 (of the ids as unsigned 32-bit) and ids (as stored, without padding). Whole shards outside the range are not read."""
    shards = spark.read.parquet(path)
    if first or count is not None:
        shards = shards.filter((F.col("first_slot") + F.col("n") > first) & (F.col("first_slot") < (first + count if count is not None else 1 << 62)))
    stride, kind, last = width * id_bytes, {2: "<u2", 4: "<u4"}[id_bytes], first + count if count is not None else 1 << 62

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, slot, n, data, docs, pieces, lengths in zip(*(c.to_pylist() for c in batch.columns)):
                ids = [data[i * stride : i * stride + lengths[i] * id_bytes] for i in range(n)] if with_ids else []
                wide = np.frombuffer(data, kind).reshape(n, width).astype("<u4")
                crcs = [zlib.crc32(wide[i, :k]) for i, k in enumerate(lengths)]
                cols = [range(slot, slot + n), [shard] * n, [i * stride for i in range(n)], docs, pieces, lengths, crcs, *([ids] * with_ids)]
                types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary()]
                out = pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, types)], names=["slot", "shard", "byte_offset", "doc_id", "piece", "length", "ids_crc32"] + ["ids"] * with_ids)
                yield out.slice(max(0, first - slot), max(0, min(last, slot + n) - max(first, slot)))

    schema = "slot long, shard long, byte_offset long, doc_id long, piece int, length long, ids_crc32 long" + ", ids binary" * with_ids
    return shards.select("shard", "first_slot", "n", "data", "doc_ids", "pieces", "lengths").mapInArrow(cut, schema)


def export_raw(spark: SparkSession, path: str, raw: str, width: int, per_shard: int = 256, id_bytes: int = 4, shards_a_file: int = 16) -> int:
    """The shards as plain files: file=k holds the slots from k * shards_a_file * per_shard on, in order, one record of raw_stride(width,
    id_bytes) bytes each (doc_id and length as little-endian 64-bit integers, -2^63 for a null id; the ids, padded; a line feed). So a slot is found by
    multiplication, and a reader goes on from any byte offset. Spark's text writer makes them, which any Hadoop file system takes. Returns the
    slots of a file."""

    def records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        stride = width * id_bytes
        for batch in batches:
            for shard, n, data, docs, lengths in zip(*(c.to_pylist() for c in batch.columns)):
                out = np.zeros((n, raw_stride(width, id_bytes)), np.uint8)
                head = np.array([[-(2**63) if d is None else d, k] for d, k in zip(docs, lengths)], "<i8")
                out[:, :16] = head.view(np.uint8).reshape(n, 16)
                out[:, 16 : 16 + stride] = np.frombuffer(data, np.uint8).reshape(n, stride)
                out[:, -1] = 10
                yield pa.RecordBatch.from_arrays([pa.array([shard // shards_a_file]), pa.array([shard]), pa.array([out.tobytes()[:-1]], pa.binary())], names=["file", "shard", "data"])

    shards = spark.read.parquet(path).select("shard", "n", "data", "doc_ids", "lengths").mapInArrow(records, "file long, shard long, data binary")
    files = max(1, (shards.agg(F.max("file")).first()[0] or 0) + 1)
    dealt = shards.repartitionById(files, F.col("file").cast("int")).sortWithinPartitions("file", "shard")
    # one writer a file; the last line feed of a shard is the writer's
    dealt.select("file", F.col("data").cast("string").alias("value")).write.mode("overwrite").partitionBy("file").text(raw)
    return shards_a_file * per_shard


def raw_stride(width: int, id_bytes: int) -> int:
    return 16 + width * id_bytes + 1


def read_raw(stream, width: int, id_bytes: int, slot: int, count: int) -> list[tuple[int | None, bytes]]:
    """doc_id and ids of count records of one raw file, an open binary stream, from its slot-th on: one seek and one read."""
    stride = raw_stride(width, id_bytes)
    stream.seek(slot * stride)
    data, out = stream.read(count * stride), []
    for at in range(0, len(data), stride):
        doc, n = np.frombuffer(data, "<i8", 2, at).tolist()
        out.append((None if doc == -(2**63) else doc, data[at + 16 : at + 16 + n * id_bytes]))
    return out
