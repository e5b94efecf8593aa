"""Packing of token pieces into sequences by the sum-of-squares rule.

With N(g) the number of open sequences of gap g, a piece goes where the sum of N(g)^2 becomes
least: into an open sequence or into a new one; among equals into the smallest gap. Pieces come in
order of falling length. The pieces are dealt by hash to shards of about SHARD pieces that are packed
independently, each in bounded memory; what a shard leaves badly filled is packed once more together
with what others left.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.llm.common import checkpointed
from orbitguard.llm.tokens import token_pieces

#: Pieces of a shard, on average.
SHARD = 4096
#: A sequence less filled than this is packed again in the second round.
WELL_FILLED = 0.97


def sum_of_squares(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Sequence and offset of each length, in the order given; lengths are 1 to capacity."""
    counts = np.zeros(capacity + 1, np.int64)  # counts[0] stays 0: full sequences are closed
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    where, offset, n = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64), 0
    far = np.int64(1 << 40)
    for i, s in enumerate(lengths.tolist()):
        now = counts[s:capacity]  # gaps s .. capacity - 1
        best = None
        if len(now):
            cost = 2 * (counts[: capacity - s] - now) + 2
            cost[0] -= 1  # closes a sequence: only one count changes
            cost[now == 0] = far
            k = int(cost.argmin())
            best = k if cost[k] <= (2 * int(counts[capacity - s]) + 1 if s < capacity else 0) else None
        if best is None:
            b, gap, n = n, capacity, n + 1
        else:
            gap = s + best
            b = stacks[gap].pop()
            counts[gap] -= 1
        where[i], offset[i] = b, capacity - gap
        if gap > s:
            stacks[gap - s].append(b)
            counts[gap - s] += 1
    return where, offset


def _packed(frame: pd.DataFrame, capacity: int) -> pd.DataFrame:
    frame = frame.sort_values(["length", "_order"], ascending=[False, True], kind="stable")
    seq, offset = sum_of_squares(frame["length"].to_numpy(), capacity)
    return frame.assign(_seq=seq, offset=offset)


def pack_pieces(pieces: DataFrame, capacity: int = 4096, order: tuple[str, ...] = ("doc_id", "piece")) -> DataFrame:
    """pieces with sequence_id and offset; pieces has a column length of 1 to capacity.

    Ties in length go by a hash of the order columns, so reruns agree up to rows that repeat. An empty table stays empty.
    Other columns are kept; columns sequence_id and offset are replaced.
    """
    keep = [c for c in pieces.columns if c not in ("sequence_id", "offset")]
    rows = checkpointed(pieces.select(*keep).withColumn("_order", F.xxhash64(*order)))
    n = rows.count()
    shards = -(-n // SHARD) or 1
    schema = rows.schema

    def first(frame: pd.DataFrame) -> pd.DataFrame:
        out = _packed(frame, capacity)
        filled = out.groupby("_seq")["length"].transform("sum")
        out["_done"] = filled >= WELL_FILLED * capacity
        return out[names + ["_shard", "_seq", "offset", "_done"]]

    def second(frame: pd.DataFrame) -> pd.DataFrame:
        return _packed(frame, capacity)[names + ["_shard", "_seq", "offset"]]

    names = schema.names
    own = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)
    dealt = rows.withColumn("_shard", F.pmod("_order", F.lit(shards)))
    once = checkpointed(dealt.groupBy("_shard").applyInPandas(first, f"{own}, _shard long, _seq long, offset long, _done boolean"))
    left = once.filter(~F.col("_done"))
    # fewer shards, so that what remains is packed in a larger company
    again = max(1, -(-left.count() // SHARD))
    redone = left.select(*names, F.pmod(F.xxhash64("_order"), F.lit(again)).alias("_shard")).groupBy("_shard").applyInPandas(second, f"{own}, _shard long, _seq long, offset long")
    both = once.filter("_done").drop("_done").withColumn("_round", F.lit(0)).unionByName(redone.withColumn("_round", F.lit(1)))
    seq = (F.col("_shard") * (1 << 32) + F.col("_seq")) * 2 + F.col("_round")
    return both.select(*keep, seq.cast("long").alias("sequence_id"), "offset")


def pack_documents(docs: DataFrame, tokenizer_file: str, capacity: int = 4096, end_id: int = 1, id_col: str = "doc_id", text: str = "text", **encoding) -> DataFrame:
    """Pieces of all documents (see token_pieces) with the sequence and the offset of each. Texts are not shuffled."""
    return pack_pieces(token_pieces(docs, tokenizer_file, capacity, end_id, id_col, text, **encoding), capacity, (id_col, "piece"))
