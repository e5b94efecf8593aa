"""Token counts of whole texts for a sentencepiece BPE model, by a whole-token shortcut.

A text is cut where no merge can cross: before a space that follows another character, and
around a line feed. That this is safe is proved from the vocabulary: no piece holds the space
marker behind another character, and none holds a line feed. Which vocabulary strings encode
alone as one token is likewise proved once, on the driver; such pre-tokens count 1 without any
merge. Only the remaining pre-tokens are merged by the library, each distinct one once a batch.

Texts with the marker itself, with runs of spaces or with a leading space are counted whole by
the library, since there a run of markers may form one piece.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbitguard.llm.common import small_batches, whole

MARK = "▁"
#: Most pre-tokens that a Python worker remembers; further ones are merged again in each batch.
REMEMBERED = 250_000


@lru_cache(maxsize=4)
def processor(model_file: str):
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=model_file)


@lru_cache(maxsize=4)
def proven(model_file: str) -> tuple[bool, tuple[str, ...]]:
    """Whether pre-tokens are independent in this model, and those that are one token."""
    sp = processor(model_file)
    pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))]
    crossing = any("\n" in p or MARK in p.lstrip(MARK) for p in pieces)
    # an identity normaliser with a dummy prefix: what the cut at spaces and line feeds relies on
    probe = "x \nﬁ Á x\t x "
    kept = sp.decode(sp.encode(probe)) == probe and sp.encode("x")[0] == sp.piece_to_id(MARK + "x")
    words = [p[1:] for p in pieces if p.startswith(MARK) and len(p) > 1 and MARK not in p[1:]]
    single = tuple(w for w, ids in zip(words, sp.encode(words, num_threads=1)) if len(ids) == 1)
    return not crossing and kept, single


class PreTokenCounter:
    """Counts tokens of texts; keeps the counts of pre-tokens between batches."""

    def __init__(self, model_file: str, independent: bool, single: tuple[str, ...], remembered: int = REMEMBERED):
        self.sp, self.independent, self.remembered = processor(model_file), independent, remembered
        self.known = dict.fromkeys(single, 1)
        self.known[""] = 1  # a lone space before a line feed or at the end

    def _merge(self, new: list[str]) -> list[int]:
        # a pre-token behind a line feed has no space before it: the library's dummy prefix is one token too many
        return [len(ids) - (w[0] == "\n") for w, ids in zip(new, self.sp.encode(new, num_threads=1))]

    def __call__(self, texts: list[str]) -> list[int]:
        plain = [self.independent and bool(t) and t[0] != " " and "  " not in t and MARK not in t for t in texts]
        cut = [t.replace("\n", " \n").split(" ") if ok else () for t, ok in zip(texts, plain)]
        new = list(set(chain.from_iterable(cut)).difference(self.known))
        self.known.update(zip(new, self._merge(new)))
        count = self.known.__getitem__
        out = [sum(map(count, c)) if ok else len(self.sp.encode(t)) for t, c, ok in zip(texts, cut, plain)]
        if len(self.known) > self.remembered:
            for w in new:
                del self.known[w]
        return out


_COUNTERS: dict[str, PreTokenCounter] = {}


def token_count(text: Column, model_file: str) -> Column:
    """Tokens of a text column (null: 0) without begin and end tokens. A leading line feed needs no care: the dummy
    prefix is then the empty pre-token before it."""
    independent, single = proven(model_file)

    @F.pandas_udf("long")
    def counted(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        if model_file not in _COUNTERS:
            _COUNTERS[model_file] = PreTokenCounter(model_file, independent, single)
        for texts in batches:
            yield pd.Series(_COUNTERS[model_file](texts.tolist()), dtype="int64")

    return counted(whole(text))


def count_tokens(docs: DataFrame, model_file: str, limit: int = 4096, text: str = "text") -> DataFrame:
    """docs with n_bytes, n_tokens and over_limit (n_tokens > limit); columns of these names are replaced.

    Null and empty texts have 0 tokens; repeated rows are counted each; an empty table stays empty. Scan only: no shuffle.
    """
    small_batches(docs.sparkSession)
    return docs.withColumns({"n_bytes": F.octet_length(whole(text)).cast("long"), "n_tokens": token_count(F.col(text), model_file)}).withColumn("over_limit", F.col("n_tokens") > limit)
