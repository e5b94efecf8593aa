"""Document fingerprints by consistent weighted sampling.

A text is a bag of words, each weighted by its count. For each of SAMPLES independent samples and
each term, two gamma(2, 1) draws and one uniform draw, fixed by hashing, give a quantised log weight
and a score; the term of least score with its quantised weight is the sample. Two texts agree
in a sample with a probability equal to the generalised Jaccard similarity of their bags
(sum of least over sum of greatest weights), so the share of equal samples estimates it.

A term is the 64-bit hash of its word, and its draws come from that hash: no two words share them. The draws of the words
that a Python worker meets first, the frequent ones, are kept in a table of bounded size; those of others are made again.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbitguard.llm.common import shuffle_partitions, small_batches, whole

SAMPLES = 128
#: Words of which a worker keeps the hash; terms of which it keeps the draws for good and for a while; terms that are drawn at once.
REMEMBERED, KEPT, RECENT, BLOCK = 300_000, 57_344, 8192, 4096


def _mixed(x: np.ndarray) -> np.ndarray:
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return x ^ (x >> np.uint64(31))


def _uniform(bits: np.ndarray, shift: int, n: int) -> np.ndarray:
    """n bits as a uniform in (0, 1), exact in single precision."""
    return ((bits >> np.uint64(shift) & np.uint64((1 << n) - 1)).astype(np.float32) + np.float32(0.5)) * np.float32(2.0**-n)


def draws(terms: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """By term and sample, alike on every machine: the score of a term of weight 1, the gamma draw r and the uniform draw."""
    seeds = _mixed(np.arange(2 * SAMPLES, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    x, y = _mixed(terms[:, None] + seeds[:SAMPLES]), _mixed(terms[:, None] + seeds[SAMPLES:])
    r = -np.log(_uniform(x, 0, 23) * _uniform(x, 23, 23))
    beta = _uniform(x, 46, 18)
    score = np.log(-np.log(_uniform(y, 0, 23) * _uniform(y, 23, 23)))
    return score + (r * beta - r), r, beta


class _Draws:
    """Draws by term in one table: of the first KEPT terms, and behind them of RECENT others, which an edited text soon asks for again."""

    def __init__(self):
        self.place: dict[int, int] = {}
        self.recent: dict[int, int] = {}
        self.table = [np.empty((1024, SAMPLES), np.float32) for _ in range(3)]

    def __call__(self, terms: np.ndarray) -> np.ndarray:
        """Rows of the table, good until the next call; at most RECENT terms."""
        names = terms.tolist()
        place = np.fromiter(map(self.place.get, names, repeat(-1)), np.int64, len(names))
        new = np.flatnonzero(place < 0)
        if self.recent and len(new):
            if len(self.place) + len(self.recent) + len(new) > KEPT + RECENT:
                self.recent.clear()
            place[new] = [self.recent.get(names[i], -1) for i in new.tolist()]
            new = np.flatnonzero(place < 0)
        if len(new):
            first = len(self.place) + len(self.recent)
            while first + len(new) > len(self.table[0]):
                self.table = [np.concatenate((x, np.empty_like(x))) for x in self.table]
            for x, made in zip(self.table, draws(terms[new])):
                x[first : first + len(new)] = made
            place[new] = np.arange(first, first + len(new))
            room = 0 if self.recent else max(0, KEPT - first)
            at = [names[i] for i in new.tolist()]
            self.place.update(zip(at[:room], range(first, first + room)))
            self.recent.update(zip(at[room:], range(first + room, first + len(at))))
        return place


_DRAWS = _Draws()


class _Terms(dict):
    def __missing__(self, word: str) -> int:
        from xxhash import xxh3_64_intdigest

        term = xxh3_64_intdigest(word.encode("utf-8", "surrogatepass"))
        if len(self) < REMEMBERED:
            self[word] = term
        return term


_TERMS = _Terms()


def signature(text: str) -> np.ndarray:
    """SAMPLES 16-bit values; a text without words has 65535 everywhere. Terms are taken in blocks, so a text of any vocabulary fits."""
    words = text.split()
    if not words:
        return np.full(SAMPLES, 0xFFFF, np.uint16)
    terms, weights = np.unique(np.fromiter(map(_TERMS.__getitem__, words), np.uint64, len(words)), return_counts=True)
    least, value = np.full(SAMPLES, np.inf, np.float32), np.zeros(SAMPLES, np.uint64)
    for at in range(0, len(terms), BLOCK):
        some, own = terms[at : at + BLOCK], weights[at : at + BLOCK]
        rows = _DRAWS(some)
        score, r, beta = _DRAWS.table
        a, heavy = score[rows], np.flatnonzero(own > 1)
        rh = r[rows[heavy]]
        level = np.floor(np.log(own[heavy])[:, None].astype(np.float32) / rh + beta[rows[heavy]])
        a[heavy] -= rh * level
        best = a.argmin(axis=0)
        t = np.zeros(SAMPLES, np.int64)
        if len(heavy):
            place = np.minimum(np.searchsorted(heavy, best), len(heavy) - 1)
            hit = heavy[place] == best
            t[hit] = level[place[hit], np.flatnonzero(hit)].astype(np.int64)
        lowest = a[best, np.arange(SAMPLES)]
        better = lowest < least
        least = np.where(better, lowest, least)
        value = np.where(better, _mixed(some[best] + (t + 1).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), value)
    return np.minimum(value >> np.uint64(48), np.uint64(0xFFFE)).astype(np.uint16)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    return float((a == b).mean())


def as_text(sig: np.ndarray) -> str:
    return sig.astype(">u2").tobytes().hex()


def fingerprint(text: Column) -> Column:
    """The fingerprint of a text column as hexadecimal digits (null: as an empty text)."""

    @F.pandas_udf("string")
    def own(texts: pd.Series) -> pd.Series:
        return pd.Series([as_text(signature(t)) for t in texts], dtype=object)

    return own(whole(text))


def with_next(docs: DataFrame, id_col: str, text: str) -> DataFrame:
    """Rows dealt by id ranges and sorted, so that one pass sees each document's successor: _bucket, _copy, id, text.

    The ends of the ranges are ids of the table itself, so the first row of each range is known by its id alone; it
    also goes to the range before, as a copy (_copy = 1). The first row of all goes to the last range.
    """
    spark = docs.sparkSession
    n = shuffle_partitions(spark)
    first = -(2**63)  # null ids come before all others
    place_of = F.coalesce(F.col(id_col).cast("long"), F.lit(first))
    ends = docs.select(F.percentile_approx(place_of, [i / n for i in range(1, n)] or [0.5], 100 * n), F.min(place_of)).first()
    least = ends[1]
    cuts = np.array(sorted({x for x in ends[0] or [] if x > least}), np.int64)

    @F.pandas_udf("array<int>")
    def places(ids: pd.Series) -> pd.Series:
        out = []
        for x in ids.tolist():
            k = int(np.searchsorted(cuts, x, side="right"))
            own = [2 * k]
            if k and x == cuts[k - 1]:
                own.append(2 * k - 1)
            if x == least:
                own.append(2 * len(cuts) + 1)
            out.append(own)
        return pd.Series(out)

    dealt = docs.select(F.col(id_col).cast("long").alias("id"), place_of.alias("key"), whole(text).alias("text")).withColumn("place", F.explode(places("key")))
    dealt = dealt.select(F.shiftright("place", 1).alias("_bucket"), F.col("place").bitwiseAND(1).alias("_copy"), "id", "text")
    return dealt.repartitionById(n, F.col("_bucket")).sortWithinPartitions("_bucket", "_copy", F.col("id").asc_nulls_first(), "text")


def edited(text: str, following: str) -> str:
    """The last half of the text replaced by the first code points of the following one."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    last: tuple | None = None  # bucket, id, text, signature of the row that waits for its successor
    for batch in batches:
        out = []
        for bucket, copy, i, text in zip(*(c.to_pylist() for c in batch.columns)):
            if last is None and copy:
                continue  # a further row of the same id behind the successor
            sig = signature(text)
            if last is not None and last[0] == bucket:
                new = edited(last[2], text)
                new_sig = signature(new)
                out.append((last[1], len(last[2]), hashlib.sha256(new.encode()).hexdigest(), as_text(last[3]), as_text(new_sig), likeness(last[3], new_sig), likeness(last[3], sig)))
            last = None if copy else (bucket, i, text, sig)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), _TYPES)], names=_NAMES)


_NAMES = ["id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
_TYPES = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]


def fingerprint_documents(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """Fingerprints of each text and of its edited form, with their likeness to each other and to the next document's.

    The next document is the one of the next greater id, after the last the first. Null ids come first; rows of one id
    are ordered by text. Null texts are empty; an empty text is alike (1.0) to empty ones only. The texts are shuffled once, by
    id range; an empty table gives no rows, other columns are not used.
    """
    small_batches(docs.sparkSession)
    schema = "id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return with_next(docs, id_col, text).mapInArrow(_compared, schema).withColumnRenamed("id", id_col)
