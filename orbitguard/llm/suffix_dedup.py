"""Removal of byte strings that also start in a document of a smaller id, by suffix sorting.

All strings of SPAN bytes (windows) are judged, over all documents, without shuffling all of them. A window is
assigned to the least hash among its grams of GRAM bytes, so equal windows meet under equal hashes. Successive
windows of equal least hash form a piece, about one for 18 bytes. Hashes say what has to meet, bytes decide:

1. only hashes of pieces travel, dealt by least hash; under a hash that one document alone has, nothing is covered;
2. pieces under a hash of several documents are cut from the texts and dealt by it with their bytes. Pieces of equal bytes
   are one string there: all but those of its least id are covered as a whole;
3. the windows of what remains - pieces that differ but share the gram - are suffixes that deep-shallow sorting orders by their
   first SPAN bytes. Windows of equal bytes form a class, and all but those of its smallest id are covered.

Copies within a task's share of the table are compared there and travel as positions only, so a passage that a third of the
documents hold meets in a few entries. A gram that a sample shows in very many different contexts is no good key: its
windows are dealt one by one, by a hash of the whole window, so that under one key all are alike and a task's share has one of
them. What comes back to a document are merged spans.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.llm.common import broadcast_if_small, checkpointed, partitions_for, small_batches, tabled, trim, whole
from orbitguard.llm.suffix_sort import deep_shallow_sort

SPAN, GRAM = 50, 20
#: Bytes of text that are hashed at once, entries a task gathers before it sends them, windows sorted at once.
CHUNK, GATHERED, SORTED = 1 << 20, 1_000_000, 1_500_000
#: Documents and positions up to which per-document results are broadcast; beyond either the join shuffles.
BROADCAST_DOCS, BROADCAST_MARKS = 500_000, 6_000_000
NONE = np.zeros(0, np.uint64)
#: Of so many documents one is looked at for grams of many contexts; contexts (estimated) beyond which a gram is no key; how many grams at most.
SAMPLED, MANY, MOST_HOT = 16, 100_000, 20_000


def _mix(x: np.ndarray) -> np.ndarray:
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(32)
    return x


@lru_cache(maxsize=2)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    base = 0x9E3779B97F4A7C15
    out = []
    for b in (base, pow(base, -1, 1 << 64)):
        p = np.full(n, b, np.uint64)
        p[0] = 1
        out.append(np.multiply.accumulate(p))
    return out[0], out[1]


def least_hashes(text: bytes, span: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """For each place the least gram hash of the window that starts there (meaningless near the end), and hashes of 8-byte words."""
    n = len(text)
    words = _mix(np.ndarray((n + span,), "<u8", text + bytes(span + 8), strides=(1,)).astype(np.uint64))
    h = words[:n].copy()
    for at in [*range(8, gram - 7, 8), *([gram - 8] if gram % 8 else [])]:
        h = _mix(h * np.uint64(3) + words[at : at + n])
    reach, width = 1, span - gram + 1
    m = np.concatenate((h, np.full(span, h.max() if n else 0, np.uint64)))
    while 2 * reach <= width:
        m = np.minimum(m[:-reach], m[reach:])
        reach *= 2
    if width > reach:
        m = np.minimum(m[: reach - width], m[width - reach :])
    return m[:n], words


def window_keys(text: bytes, span: int, gram: int, bits: int, hot: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For each place the key of the window that starts there, of so many bits; sums of hashed words, from which hashes of longer
    strings come, with their inverse powers; and words."""
    n = len(text)
    m, words = least_hashes(text, span, gram)
    power, inverse = _powers(1 << max(16, (n + span).bit_length()))
    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(words[: n + 1] * power[: n + 1], dtype=np.uint64)))
    mask = np.uint64((1 << bits) - 1)
    keys = _mix(m) & mask
    if len(hot):
        at = np.flatnonzero(np.isin(keys, hot))
        at = at[at + span - 7 < len(total)]
        keys[at] = _mix((total[at + span - 7] - total[at]) * inverse[at]) & mask
    return keys, total, inverse, words


def pieces_of(texts: list[bytes], span: int, gram: int, bits: int = 48, hot: np.ndarray = NONE) -> tuple[np.ndarray, ...]:
    """Text number, start, windows, key and content hash of the pieces of some texts."""
    sizes = np.array([len(t) for t in texts], np.int64)
    ends = np.cumsum(sizes)
    text = b"".join(texts)
    n = len(text)
    if not n:
        return (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64),) * 2
    keys, total, inverse, _ = window_keys(text, span, gram, bits, hot)
    of = np.repeat(np.arange(len(texts)), sizes)
    valid = np.arange(n) + span <= ends[of]
    fresh = valid.copy()
    fresh[1:] &= (keys[1:] != keys[:-1]) | (of[1:] != of[:-1])
    last = valid.copy()
    last[:-1] &= fresh[1:] | ~valid[1:]
    start, stop = np.flatnonzero(fresh), np.flatnonzero(last)
    count = stop - start + 1
    content = _mix((total[stop + span - 7] - total[start]) * inverse[start] + count.astype(np.uint64) * np.uint64(0x94D049BB133111EB))
    doc = of[start]
    return doc, start - (ends - sizes)[doc], count, keys[start], content & np.uint64((1 << bits) - 1)


def _in_chunks(texts: list[bytes]) -> Iterator[tuple[int, list[bytes]]]:
    first, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= CHUNK or i == len(texts) - 1:
            yield first, texts[first : i + 1]
            first, size = i + 1, 0


def _six(x: np.ndarray) -> bytes:
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]).tobytes()


def _from_six(data: bytes, n: int) -> np.ndarray:
    out = np.zeros((n, 8), np.uint8)
    out[:, :6] = np.frombuffer(data, np.uint8).reshape(n, 6)
    return out.view("<u8").ravel()


def _planes(*arrays: np.ndarray) -> bytes:
    """Integers as byte planes, compressed: neighbours are alike in their upper bytes."""
    raw = b"".join(np.ascontiguousarray(a.view(np.uint8).reshape(len(a), -1).T).tobytes() for a in arrays)
    return struct.pack("<I", len(raw)) + pa.compress(raw, codec="zstd", asbytes=True)


def _from_planes(data: bytes, kinds: list[tuple[str, int]]) -> list[np.ndarray]:
    raw, at, out = pa.decompress(data[4:], decompressed_size=struct.unpack("<I", data[:4])[0], codec="zstd", asbytes=True), 0, []
    for kind, n in kinds:
        w = np.dtype(kind).itemsize
        out.append(np.ascontiguousarray(np.frombuffer(raw, np.uint8, n * w, at).reshape(w, n).T).view(kind).ravel())
        at += n * w
    return out


def _pack(ids, vs, doc, start, count, key) -> bytes:
    """One blob of entries; doc numbers into ids and vs."""
    used, doc = np.unique(doc, return_inverse=True)
    small = _planes(ids[used].astype("<i8"), vs[used].astype("<u4"), doc.astype("<u4"), start.astype("<u4"), count.astype("<u4"))
    return struct.pack("<III", len(doc), len(used), len(small)) + small + _six(key)


def _unpack(blob: bytes) -> tuple[np.ndarray, ...]:
    n, d, k = struct.unpack("<III", blob[:12])
    ids, vs, doc, start, count = _from_planes(blob[12 : 12 + k], [("<i8", d), ("<u4", d), ("<u4", n), ("<u4", n), ("<u4", n)])
    return ids[doc], vs[doc].astype(np.int64), start.astype(np.int64), count.astype(np.int64), _from_six(blob[12 + k :], n)


_ROW = "part int, id long, v long, mark long, blob binary"


def _rows(part, ids, vs, marks, blobs) -> pa.RecordBatch:
    cols = [pa.array(part, pa.int32()), pa.array(ids, pa.int64()), pa.array(vs, pa.int64()), pa.array(marks, pa.int64()), pa.array(blobs, pa.binary())]
    return pa.RecordBatch.from_arrays(cols, names=["part", "id", "v", "mark", "blob"])


def _marks(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    return start << 32 | count


def _mark_rows(parts: int, ids, vs, marks) -> Iterator[pa.RecordBatch]:
    part = (_mix(ids.astype(np.uint64)) % np.uint64(parts)).astype(np.int32)
    for i in range(0, len(ids), 100_000):
        k = len(ids[i : i + 100_000])
        yield _rows(part[i : i + k], ids[i : i + k], vs[i : i + k], marks[i : i + k], pa.nulls(k, pa.binary()))


def _sent(parts: int, span: int, texts: list[bytes], ids, vs, doc, start, count, key, content) -> Iterator[pa.RecordBatch]:
    """What one task has gathered: entries by key, and marks of the pieces that a smaller id of the same share has with the same bytes."""
    whole_piece = _mix(key ^ _mix(content))
    order = np.lexsort((ids[doc], whole_piece))
    first = np.flatnonzero(np.append(True, whole_piece[order][1:] != whole_piece[order][:-1])) if len(order) else order
    head = np.repeat(order[first], np.diff(np.append(first, len(order))))
    maybe = ids[doc][order] > ids[doc][head]
    a, b = order[maybe], head[maybe]
    size = (count + span - 1).tolist()
    places = zip(doc[a].tolist(), start[a].tolist(), doc[b].tolist(), start[b].tolist(), a.tolist(), b.tolist())
    same = np.fromiter((texts[x][i : i + size[p]] == texts[y][j : j + size[q]] for x, i, y, j, p, q in places), bool, len(a))
    covered = np.zeros(len(order), bool)
    covered[a[same]] = True
    yield from _mark_rows(parts, ids[doc][covered], vs[doc][covered], _marks(start[covered], count[covered]))
    keep = np.flatnonzero(~covered)
    part = (key[keep] % np.uint64(parts)).astype(np.int64)
    by = np.argsort(part, kind="stable")
    keep, part = keep[by], part[by]
    cuts = np.flatnonzero(np.diff(part, prepend=-1))
    for a, b in zip(cuts, np.append(cuts[1:], len(part))):
        k = keep[a:b]
        yield _rows([int(part[a])], [None], [None], [None], [_pack(ids, vs, doc[k], start[k], count[k], key[k])])


def entries(docs: DataFrame, parts: int, span: int, gram: int, bits: int, hot: np.ndarray) -> DataFrame:
    """docs(id, v, text) to entry blobs and marks."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        ids: list[np.ndarray] = []
        vs: list[np.ndarray] = []
        kept: list[bytes] = []
        docs_held = n = 0

        def flush():
            cols = [np.concatenate(c) for c in zip(*held)]
            return _sent(parts, span, kept, np.concatenate(ids), np.concatenate(vs), *cols)

        for batch in batches:
            ids.append(batch.column(0).to_numpy(zero_copy_only=False))
            vs.append(batch.column(1).to_numpy(zero_copy_only=False))
            texts = [t.encode("utf-8", "surrogatepass") for t in batch.column(2).to_pylist()]
            kept += texts
            for first, part in _in_chunks(texts):
                doc, *rest = pieces_of(part, span, gram, bits, hot)
                held.append((doc + docs_held + first, *rest))
                n += len(doc)
            docs_held += len(texts)
            if n >= GATHERED:
                yield from flush()
                held, ids, vs, kept, docs_held, n = [], [], [], [], 0, 0
        if n:
            yield from flush()
        held.clear()
        kept.clear()
        trim()

    return docs.mapInArrow(scan, _ROW)


def hot_keys(docs: DataFrame, span: int, gram: int, bits: int, many: int, sampled: int) -> np.ndarray:
    """Keys with more than about many different pieces, as a sample of documents shows them. They only decide how windows are dealt."""

    def contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [t.encode("utf-8", "surrogatepass") for t in batch.column(0).to_pylist()]
            for _, part in _in_chunks(texts):
                *_, key, content = pieces_of(part, span, gram, bits)
                by = np.lexsort((content, key))
                key, content = key[by], content[by]
                fresh = np.append(True, (key[1:] != key[:-1]) | (content[1:] != content[:-1]))[: len(key)]
                found, n = np.unique(key[fresh], return_counts=True)
                some = n >= 4
                yield pa.RecordBatch.from_arrays([pa.array(found[some].astype(np.int64)), pa.array(n[some].astype(np.int64))], names=["key", "n"])
        trim()

    some = docs.filter(F.pmod(F.xxhash64("id"), F.lit(sampled)) == 0).select("text")
    seen = some.mapInArrow(contexts, "key long, n long").groupBy("key").agg((F.sum("n") * sampled).alias("n"))
    rows = seen.filter(F.col("n") > many).orderBy(F.desc("n"), "key").limit(MOST_HOT).collect()
    return np.array(sorted(r.key for r in rows), np.uint64)


def judged(dealt: DataFrame) -> DataFrame:
    """Entries of equal key, met in one partition, to id, v, mark and todo (other documents have the key: the bytes must be compared)."""

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got: list[tuple] = []
        for batch in batches:
            blobs = batch.column(4)
            got += [_unpack(b) for b in blobs.drop_null().to_pylist()]
            plain = batch.filter(blobs.is_null())
            if plain.num_rows:
                yield pa.RecordBatch.from_arrays([*plain.columns[1:4], pa.array(np.zeros(plain.num_rows, bool))], names=["id", "v", "mark", "todo"])
        if not got:
            return
        ids, vs, start, count, key = (np.concatenate(c) for c in zip(*got))
        got.clear()
        order = np.argsort(key, kind="stable")
        own, key = ids[order], key[order]
        g = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        shared = np.repeat(np.minimum.reduceat(own, g) != np.maximum.reduceat(own, g), np.diff(np.append(g, len(own))))
        k = order[shared]
        marks = _marks(start[k], count[k])
        for i in range(0, len(k), 100_000):
            s = slice(i, i + 100_000)
            yield pa.RecordBatch.from_arrays([pa.array(x[s]) for x in (ids[k], vs[k], marks, np.ones(len(k), bool))], names=["id", "v", "mark", "todo"])

    return dealt.mapInArrow(judge, "id long, v long, mark long, todo boolean")


def cut_pieces(found: DataFrame, parts: int, span: int, gram: int, bits: int, hot: np.ndarray) -> DataFrame:
    """id, v, text and marks of pieces to part and blobs of the pieces' bytes."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, vs = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            texts = [t.encode("utf-8", "surrogatepass") for t in batch.column(2).to_pylist()]
            marks = [np.sort(np.array(m, np.int64)) for m in batch.column(3).to_pylist()]
            held, data = [], []
            for first, some in _in_chunks(texts):
                keys, *_ = window_keys(b"".join(some), span, gram, bits, hot)
                at = 0
                for i, t in enumerate(some, first):
                    s, c = marks[i] >> 32, marks[i] & 0xFFFFFFFF
                    held.append((np.full(len(s), i), s, c + span - 1, keys[at + s]))
                    data += [t[a:b] for a, b in zip(s.tolist(), (s + c + span - 1).tolist())]
                    at += len(t)
            if not data:
                continue
            doc, start, size, key = (np.concatenate(c) for c in zip(*held))
            part = (key % np.uint64(parts)).astype(np.int64)
            by = np.argsort(part, kind="stable")
            edges = np.flatnonzero(np.diff(part[by], prepend=-1))
            for a, b in zip(edges, np.append(edges[1:], len(by))):
                k = by[a:b]
                blob = _pack(ids, vs, doc[k], start[k], size[k], key[k]) + b"".join(data[i] for i in k.tolist())
                yield _rows([int(part[by[a]])], [None], [None], [None], [blob])

    return found.mapInArrow(cut, _ROW)


def sorted_pieces(dealt: DataFrame, span: int) -> DataFrame:
    """Windows of the pieces, sorted as suffixes; marks (id, v, mark) of those whose class has a smaller id."""

    def covered(ids, vs, start, size, key, text, offset) -> pa.RecordBatch | None:
        windows = size - span + 1
        of = np.repeat(np.arange(len(ids)), windows)
        inside = np.arange(len(of)) - np.repeat(np.cumsum(windows) - windows, windows)
        order, cls = deep_shallow_sort(text, offset[of] + inside, span, owners=ids[of], apart=key[of])
        if not len(order):
            return None
        own = ids[of[order]]
        first = np.flatnonzero(np.diff(cls, prepend=-1))
        gone = order[own > np.repeat(np.minimum.reduceat(own, first), np.diff(np.append(first, len(cls))))]
        gone = np.sort(gone)  # by piece and place
        if not len(gone):
            return None
        run = np.append(True, (np.diff(gone) != 1) | (of[gone][1:] != of[gone][:-1]))
        at = np.flatnonzero(run)
        head = gone[at]
        mark = _marks((start[of] + inside)[head], np.diff(np.append(at, len(gone))))
        return pa.RecordBatch.from_arrays([pa.array(x) for x in (ids[of[head]], vs[of[head]], mark)], names=["id", "v", "mark"])

    def judge(ids, vs, start, size, key, pieces: list[bytes]) -> Iterator[pa.RecordBatch]:
        """Whole groups of equal key: equal pieces first, then the windows of those that differ."""
        least: dict[bytes, int] = {}
        for i in np.argsort(ids, kind="stable").tolist():
            least.setdefault(pieces[i], i)
        head = np.fromiter(map(least.__getitem__, pieces), np.int64, len(pieces))
        gone = ids > ids[head]
        if gone.any():
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (ids[gone], vs[gone], _marks(start[gone], size[gone] - span + 1))], names=["id", "v", "mark"])
        left = np.flatnonzero(~gone)
        left = left[np.argsort(key[left], kind="stable")]
        if not len(left):
            return
        g = np.flatnonzero(np.append(True, key[left][1:] != key[left][:-1]))
        n, own = np.diff(np.append(g, len(left))), ids[left]
        kinds = np.add.reduceat((head[left] == left).astype(np.int64), g)
        open_ = np.repeat((kinds > 1) & (np.minimum.reduceat(own, g) != np.maximum.reduceat(own, g)), n)
        k = left[open_]
        if len(k):
            out = covered(ids[k], vs[k], start[k], size[k], key[k], b"".join(pieces[i] for i in k.tolist()), np.cumsum(size[k]) - size[k])
            if out is not None:
                yield out

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got, text = [], bytearray()
        for batch in batches:
            for blob in batch.column(4).to_pylist():
                n, _, k = struct.unpack("<III", blob[:12])
                end = 12 + k + 6 * n
                got.append(_unpack(blob[:end]))
                text += blob[end:]
        if not got:
            return
        ids, vs, start, size, key = (np.concatenate(c) for c in zip(*got))
        got.clear()
        offset = np.cumsum(size) - size
        order = np.argsort(key, kind="stable")
        edges = np.append(np.flatnonzero(np.diff(key[order], prepend=np.uint64(0)) != 0), len(order))
        edges = np.unique(np.append(0, edges))
        load = np.cumsum(np.append(0, (size - span + 1)[order]))
        a = 0
        while a < len(order):  # whole groups of equal key, up to SORTED windows if there are several
            b = edges[max(np.searchsorted(load[edges], load[a] + SORTED, side="right") - 1, np.searchsorted(edges, a) + 1)]
            k = order[a:b]
            pieces = [bytes(text[o : o + s]) for o, s in zip(offset[k].tolist(), size[k].tolist())]
            yield from judge(ids[k], vs[k], start[k], size[k], key[k], pieces)
            a = b
        trim()

    return dealt.mapInArrow(sort, "id long, v long, mark long")


def merged_spans(marks: DataFrame, span: int) -> DataFrame:
    """id, v and the maximal covered byte ranges, each as start << 32 | end."""

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for m in batch.column(2).to_pylist():
                m = np.sort(np.array(m, np.int64))
                start, end = m >> 32, np.maximum.accumulate((m >> 32) + (m & 0xFFFFFFFF) + span - 1)
                fresh = np.append(True, start[1:] > end[:-1])
                last = np.append(np.flatnonzero(fresh)[1:] - 1, len(m) - 1)
                out.append(start[fresh] << 32 | end[last])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.list_(pa.int64()))], names=["id", "v", "spans"])

    grouped = marks.groupBy("id", "v").agg(F.collect_list("mark").alias("marks"))
    return grouped.mapInArrow(merge, "id long, v long, spans array<long>")


def _joined(docs: DataFrame, per_doc: DataFrame, column: str, how: str) -> DataFrame:
    rows, total = per_doc.agg(F.count("*"), F.sum(F.size(column))).first()
    small = rows <= BROADCAST_DOCS and (total or 0) <= BROADCAST_MARKS
    return docs.join(broadcast_if_small(per_doc, BROADCAST_DOCS if small else -1, rows), ["id", "v"], how)


def covered_spans(plain: DataFrame, span: int = SPAN, gram: int = GRAM, bits: int = 48, many: int = MANY, sampled: int = SAMPLED) -> DataFrame:
    """id, v and spans of the documents plain(id, v, text) of which something is covered."""
    if not 8 <= gram <= span:
        raise ValueError("8 <= gram <= span is needed")
    parts = partitions_for(plain)
    hot = hot_keys(plain, span, gram, bits, many, sampled)
    met = entries(plain, parts, span, gram, bits, hot).repartitionById(parts, F.col("part"))
    found = tabled(judged(met), "judged")
    todo = tabled(found.filter("todo").groupBy("id", "v").agg(F.collect_list("mark").alias("marks")), "todo")
    # marks grow with the texts, so they meet by shuffle at every size
    cut = cut_pieces(plain.join(todo.hint("merge"), ["id", "v"]).select("id", "v", "text", "marks"), parts, span, gram, bits, hot)
    more = sorted_pieces(cut.repartitionById(parts, F.col("part")), span)
    return tabled(merged_spans(found.filter("not todo").select("id", "v", "mark").unionByName(more), span), "spans")


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text: str = "text", span: int = SPAN, gram: int = GRAM, **dealing) -> DataFrame:
    """docs with n_bytes, n_removed, n_spans and kept (binary: the remaining UTF-8 bytes); columns of these names are replaced.

    A byte goes if a string of span bytes covers it that also starts in a document of a smaller id. Matches never cross
    documents. Null and empty texts have no bytes; texts shorter than span lose nothing. Rows that repeat an id never
    cover each other; a row with a null id loses nothing and covers nothing. An empty table stays empty. Other columns stay,
    whatever their names. dealing: how windows are dealt (see covered_spans); results do not depend on it.
    """
    small_batches(docs.sparkSession)
    v = F.xxhash64(whole(text)).bitwiseAND(0xFFFFFFFF)
    plain = docs.filter(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), v.alias("v"), whole(text).alias("text"))
    spans = covered_spans(plain, span, gram)

    @F.pandas_udf("n_removed long, n_spans long, kept binary")
    def apart(texts: pd.Series, spans: pd.Series) -> pd.DataFrame:
        out = []
        for t, s in zip(texts, spans):
            raw = t.encode("utf-8", "surrogatepass")
            if s is None or not len(s):
                out.append((0, 0, raw))
                continue
            bounds = [(int(x) >> 32, int(x) & 0xFFFFFFFF) for x in s]
            kept, at = [], 0
            for a, b in bounds:
                kept.append(raw[at:a])
                at = b
            kept.append(raw[at:])
            out.append((sum(b - a for a, b in bounds), len(bounds), b"".join(kept)))
        return pd.DataFrame(out, columns=["n_removed", "n_spans", "kept"])

    own = [c for c in docs.columns if c not in ("n_bytes", "n_removed", "n_spans", "kept")]
    rows = docs.select(F.struct("*").alias("row"), F.col(id_col).cast("long").alias("id"), v.alias("v"))
    rows = _joined(rows, spans, "spans", "left").select("row", apart(whole(F.col("row")[text]), "spans").alias("found"))
    n_bytes = F.octet_length(whole(F.col("row")[text])).cast("long").alias("n_bytes")
    return rows.select(*[F.col("row")[c].alias(c) for c in own], n_bytes, "found.*")
