"""Toxicity of texts by a small convolutional classifier, trained and run in numpy.

A word's vector is the sum of hashed embeddings of the word and of its first four and five bytes, so
that inflected forms share weights. Filters of widths 1, 2 and 3 run over the words; each filter's
largest response in the text goes to a logistic unit. Embeddings start from how unevenly a hashed
feature occurs in the two classes, and everything is then trained by Adagrad.

The rows to learn from are bounded (max_rows, max_chars: parameters); scoring takes whole texts of
all rows. Neither the label, the language, the source nor the id enters a score. Thresholds are
calibrated by language on a part of the training rows that the weights do not see; the
threshold for all languages together is moved into the score, so that it is 0.5 there.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbitguard.llm.common import checkpointed, held_out, small_batches, trim, whole

WIDTHS, FILTERS, DIM, PAD = (1, 2, 3), 8, 12, 3
HASH_BITS, MAX_FEATURES = 24, 30_000
#: Words scored at once.
BLOCK = 60_000
_SPACE = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))


def split_words(text: str) -> list[bytes]:
    return text.lower().encode("utf-8", "ignore").translate(_SPACE).split()


def hashed(words: list[bytes]) -> np.ndarray:
    """Three hashes a word: of the word, its first four and its first five bytes."""
    crc, n = zlib.crc32, len(words)
    out = np.empty((n, 3), np.int64)
    out[:, 0] = np.fromiter(map(crc, words), np.int64, n)
    out[:, 1] = np.fromiter([crc(w[:4], 4) for w in words], np.int64, n)
    out[:, 2] = np.fromiter([crc(w[:5], 5) for w in words], np.int64, n)
    return out & ((1 << HASH_BITS) - 1)


@dataclass
class Model:
    """Weights; rows[i] is the hash of embedding i + 1, embedding 0 is that of unknown features."""

    rows: np.ndarray
    embed: np.ndarray
    filters: list[np.ndarray]
    bias: np.ndarray
    out: np.ndarray
    shift: float
    prior: float
    thresholds: dict[str, float] = field(default_factory=dict)

    def ready(self) -> None:
        self.index = np.zeros(1 << HASH_BITS, np.uint16)  # MAX_FEATURES fit
        self.index[self.rows] = np.arange(1, len(self.rows) + 1)
        # what each embedding adds to each filter at each place of its window
        self.parts = np.concatenate([self.embed @ w[j] for w in self.filters for j in range(len(w))], axis=1).astype(np.float32)

    def pooled(self, docs: list[np.ndarray]) -> np.ndarray:
        ids, starts = layout(docs, self.index)
        y = self.parts[ids[:, 0]]
        y += self.parts[ids[:, 1]]
        y += self.parts[ids[:, 2]]
        ends, best, k = np.append(starts[1:], len(ids)), [], 0
        for w in WIDTHS:
            z = y[:, k : k + FILTERS].copy()
            for j in range(1, w):
                z[:-j] += y[j:, k + j * FILTERS : k + (j + 1) * FILTERS]
            for j in range(1, w):
                z[ends - j] = -np.inf
            best.append(np.maximum.reduceat(z, starts, axis=0))
            k += w * FILTERS
        return np.concatenate(best, axis=1)

    def scores(self, texts: list[str]) -> np.ndarray:
        if not len(self.rows):
            return np.full(len(texts), self.prior)
        if not hasattr(self, "index"):
            self.ready()
        out, part, n = [], [], 0
        for i, t in enumerate(texts):
            part.append(hashed(split_words(t)))
            n += len(part[-1])
            if n >= BLOCK or i == len(texts) - 1:
                out.append(np.maximum(self.pooled(part) + self.bias, 0) @ self.out[:-1] + self.out[-1] + self.shift)
                part, n = [], 0
        return 1 / (1 + np.exp(-np.clip(np.concatenate(out), -30, 30))) if out else np.zeros(0)

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k not in ("index", "parts")}


def layout(docs: list[np.ndarray], index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Embedding rows of hashed texts, each followed by PAD empty places, and where each text starts."""
    sizes = np.array([len(d) + PAD for d in docs])
    starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    ids = np.zeros((sizes.sum(), 3), np.int32)
    n = int(sizes.sum()) - PAD * len(docs)
    if n:
        place = np.arange(n) + np.repeat(np.arange(len(docs)) * PAD, sizes - PAD)
        ids[place] = index[np.concatenate(docs)]
    return ids, starts


def _features(docs: list[np.ndarray], y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes found in at least three training texts, most uneven first, and how uneven they are."""
    seen = [np.unique(d) for d in docs]
    rows, every = np.unique(np.concatenate(seen), return_counts=True)
    often = every >= 3
    rows, every = rows[often], every[often]
    toxic = np.concatenate([s for s, t in zip(seen, y) if t] or [rows[:0]])
    at = np.searchsorted(rows, toxic)
    at = at[(at < len(rows)) & (rows[np.minimum(at, len(rows) - 1)] == toxic)] if len(rows) else at[:0]
    pos = np.bincount(at, minlength=len(rows))
    expected = every * y.mean()
    z = (pos - expected) / np.sqrt(expected * (1 - y.mean()) + 1)
    order = np.argsort(-np.abs(z), kind="stable")[:MAX_FEATURES]
    order = order[np.argsort(rows[order])]
    return rows[order], z[order]


def train(texts: list[str], labels: list[int], langs: list[str | None] | None = None, epochs: int = 8, seed: int = 1) -> Model:
    """A model of texts labelled 0 or 1. With one class only, every score is the class's share."""
    y = np.array(labels, np.int64)
    if len(set(labels)) < 2:
        return Model(np.zeros(0, np.int64), np.zeros((1, DIM), np.float32), [], np.zeros(0), np.zeros(1), 0.0, float(y.mean()) if len(y) else 0.0)
    rng = np.random.default_rng(seed)
    docs = [hashed(split_words(t)).astype(np.int32) for t in texts]  # an eighth of the memory of the words
    order = rng.permutation(len(docs))
    check = order[: len(docs) // 5]
    learn = order[len(docs) // 5 :]
    if len(set(y[learn])) < 2:
        learn = order
    rows, z = _features([docs[i] for i in learn], y[learn])
    index = np.zeros(1 << HASH_BITS, np.int32)
    index[rows] = np.arange(1, len(rows) + 1)
    embed = rng.normal(0, 0.05, (len(rows) + 1, DIM)).astype(np.float32)
    embed[0] = 0
    embed[1:, 0] = np.clip(z, -4, 4) / 4
    filters = [rng.normal(0, 0.1, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
    for w in filters:
        w[:, 0, : FILTERS // 2] += 1.0 / len(w)
    bias = np.full(FILTERS * len(WIDTHS), -0.1, np.float32)
    out = np.concatenate((rng.normal(0.2, 0.05, FILTERS * len(WIDTHS)), [-1.0])).astype(np.float32)
    weight = np.where(y == 1, 0.5 / y[learn].mean(), 0.5 / (1 - y[learn].mean()))
    past: dict[int, np.ndarray] = {}

    def step(key: int, param: np.ndarray, grad: np.ndarray, at=slice(None), rate: float = 0.05) -> None:
        g2 = past.setdefault(key, np.full_like(param, 1e-3))
        g2[at] += grad * grad
        param[at] -= rate * grad / np.sqrt(g2[at])

    for _ in range(epochs):
        for batch in np.array_split(rng.permutation(learn), max(1, len(learn) // 16)):
            ids, starts = layout([docs[i] for i in batch], index)
            ends = np.append(starts[1:], len(ids))
            x = embed[ids].sum(axis=1)
            wide = [np.concatenate([np.roll(x, -j, axis=0) for j in range(w)], axis=1) for w in WIDTHS]
            places, pooled = [], []
            for w, xs, f in zip(WIDTHS, wide, filters):
                zs = xs @ f.reshape(-1, FILTERS)
                at = np.stack([a + zs[a : b - w + 1].argmax(axis=0) for a, b in zip(starts, ends)])
                places.append(at)
                pooled.append(np.take_along_axis(zs, at, axis=0))
            h = np.concatenate(pooled, axis=1) + bias
            relu = np.maximum(h, 0)
            p = 1 / (1 + np.exp(-(relu @ out[:-1] + out[-1])))
            d = ((p - y[batch]) * weight[batch] / len(batch)).astype(np.float32)
            dh = d[:, None] * out[:-1] * (h > 0)
            step(0, out, np.concatenate((d @ relu, [d.sum()])).astype(np.float32) + 1e-4 * out)
            step(1, bias, dh.sum(axis=0))
            grad_rows: list[np.ndarray] = []
            grad_vals: list[np.ndarray] = []
            for k, (w, xs, f, at) in enumerate(zip(WIDTHS, wide, filters, places)):
                g = dh[:, k * FILTERS : (k + 1) * FILTERS]
                df = np.einsum("nf,nfk->kf", g, xs[at]).reshape(f.shape)
                for j in range(w):
                    back = g[:, :, None] * f[j].T[None]
                    on = np.abs(g) > 1e-8
                    for c in range(3):
                        grad_rows.append(ids[at + j, c][on])
                        grad_vals.append(back[on])
                step(2 + k, f, df + 1e-4 * f, rate=0.02)
            gr, gv = np.concatenate(grad_rows), np.concatenate(grad_vals)
            gr, gv = gr[gr > 0], gv[gr > 0]
            if len(gr):
                touched, where = np.unique(gr, return_inverse=True)
                total = np.zeros((len(touched), DIM), np.float32)
                np.add.at(total, where, gv)
                step(9, embed, total + 1e-4 * embed[touched], touched, 0.02)
    model = Model(rows, embed, filters, bias, out, 0.0, float(y.mean()))
    if len(set(y[check])) == 2:
        s = model.scores([texts[i] for i in check])
        model.shift = -_logit(_cut(s, y[check]))
        s = model.scores([texts[i] for i in check])
        by = np.array([langs[i] if langs and langs[i] else "" for i in check])
        for lang in map(str, sorted(set(by) - {""})):
            own = by == lang
            if y[check][own].sum() >= 10 and (1 - y[check][own]).sum() >= 10:
                model.thresholds[lang] = float(np.clip(_cut(s[own], y[check][own]), 0.3, 0.7))
    return model


def _logit(p: float) -> float:
    return float(np.log(p / (1 - p)))


def _cut(scores: np.ndarray, y: np.ndarray) -> float:
    """The threshold of best F1, in the middle between the two scores that it parts."""
    order = np.argsort(-scores, kind="stable")
    s, hit = scores[order], np.cumsum(y[order])
    f1 = 2 * hit / (np.arange(1, len(s) + 1) + y.sum())
    k = int(np.flatnonzero(f1 >= f1.max() - 1e-12)[-1])
    low = s[k + 1] if k + 1 < len(s) else 0.0
    middle = np.clip((s[k] + low) / 2, 0.02, 0.98)
    return float(middle)


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = 4000, max_chars: int = 30_000) -> Model:
    """Trains on labelled rows that are not held out: at most max_rows / 2 of each class, chosen by a hash of the id, of
    texts up to max_chars code points. The sample is bounded, so it may go to the driver (120 MB at most, 13 MB usually)."""
    known = labels.filter(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    short = docs.filter(F.char_length(whole()) <= max_chars).select("doc_id")
    known = known.join(short, "doc_id", "left_semi")
    part = [known.filter(F.col("toxic") == t).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows // 2) for t in (0, 1)]
    chosen = checkpointed(part[0].unionByName(part[1]))
    found = docs.select("doc_id", whole().alias("text"), "lang").join(F.broadcast(chosen), "doc_id").filter(F.char_length("text") <= max_chars).dropDuplicates(["doc_id"]).toPandas().sort_values("doc_id")
    model = train(found["text"].tolist(), found["toxic"].astype(int).tolist(), [x if isinstance(x, str) else None for x in found["lang"]])
    del found
    trim()
    return model


_MODELS: dict[int, Model] = {}


def toxicity_score(text: Column, model: Model) -> Column:
    key = hash((model.shift, model.embed.tobytes()))

    @F.pandas_udf("double")
    def scored(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        if key not in _MODELS:
            _MODELS.clear()  # a worker holds the tables of one model only
        own = _MODELS.setdefault(key, model)
        for texts in batches:
            yield pd.Series(own.scores(texts.tolist()), dtype="float64")
        trim()

    return scored(whole(text))


def score_documents(docs: DataFrame, model: Model, text: str = "text", lang: str | None = "lang") -> DataFrame:
    """docs with score, predicted (score >= 0.5), threshold and rejected (score >= the language's threshold).

    Null and empty texts score as texts without words. Unknown and null languages have the threshold 0.5. Columns
    of these names are replaced; repeated rows score alike; an empty table stays empty. Scan only: no shuffle.
    """
    small_batches(docs.sparkSession)
    limit = F.lit(0.5)
    for name, value in sorted(model.thresholds.items()) if lang else ():
        limit = F.when(F.col(lang).eqNullSafe(name), value).otherwise(limit)
    scored = docs.withColumn("score", toxicity_score(F.col(text), model))
    return scored.withColumns({"predicted": (F.col("score") >= 0.5).cast("int"), "threshold": limit, "rejected": F.col("score") >= limit})
