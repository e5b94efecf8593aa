"""Token ids of whole texts for a word-level BPE tokenizer, remembered by white-space chunk.

The tokenizer's own pre-tokeniser drops white space and never joins over it, so a text's ids are those of
its chunks in a row. Each distinct chunk is encoded by the library once a batch, frequent ones once a worker.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.llm.common import small_batches, trim, whole

#: Chunks and words that a Python worker remembers; further ones are put together again in each batch.
REMEMBERED = 350_000
#: Bytes of text that are encoded together: more share new chunks, fewer take less memory.
TOGETHER = 16 << 20
_TAILS = ".,;:!?"


@lru_cache(maxsize=4)
def tokenizer(path: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


class Ragged:
    """Rows of ids in one growing array."""

    def __init__(self):
        self.flat, self.start, self.size = np.zeros(1 << 16, np.uint16), np.zeros(1 << 15, np.int64), np.zeros(1 << 15, np.int32)
        self.rows = self.used = 0

    def append(self, sizes: np.ndarray, ids: np.ndarray) -> int:
        """Adds rows; returns the number of the first."""
        if self.rows + len(sizes) > len(self.start):
            more = max(len(self.start), len(sizes))
            self.start, self.size = np.append(self.start, np.zeros(more, np.int64)), np.append(self.size, np.zeros(more, np.int32))
        if self.used + len(ids) > len(self.flat):
            self.flat = np.append(self.flat, np.zeros(max(len(self.flat), len(ids)), self.flat.dtype))
        if len(ids) and ids.max() > np.iinfo(self.flat.dtype).max:
            self.flat = self.flat.astype(np.uint32)
        first, at = self.rows, slice(self.rows, self.rows + len(sizes))
        self.size[at], self.start[at] = sizes, self.used + np.cumsum(sizes) - sizes
        self.flat[self.used : self.used + len(ids)] = ids
        self.rows, self.used = self.rows + len(sizes), self.used + len(ids)
        return first

    def cut(self, rows: int) -> None:
        if rows < self.rows:
            self.rows, self.used = rows, int(self.start[rows])

    def places(self, rows: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Where the ids of some rows lie, one row behind the other."""
        return np.repeat(self.start[rows] - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))


class ChunkEncoder:
    """Texts to ids. White space is ASCII white space here; what else the tokenizer takes for it stays inside a chunk.

    A new chunk of letters, with or without one mark behind them, is put together from its word in lower case and the mark,
    which the tokenizer parts as well. New words are encoded in one call and told apart by the tokens that end a word.
    """

    def __init__(self, path: str, remembered: int = REMEMBERED, remembered_words: int = REMEMBERED):
        self.tok, self.remembered, self.remembered_words = tokenizer(path), remembered, remembered_words
        self.chunks: dict[str, int] = {}
        self.words: dict[str, int] = {}
        self.of_chunk, self.of_word = Ragged(), Ragged()
        vocab = self.tok.get_vocab()
        self.ends = np.zeros(max(vocab.values()) + 1, bool)
        self.ends[[i for t, i in vocab.items() if t.endswith("</w>")]] = True
        marks = [e.ids for e in self._encoded(list(_TAILS))]
        self.marks = {m: ids[0] for m, ids in zip(_TAILS, marks) if len(ids) == 1}

    def _encoded(self, texts: list[str]):
        return self.tok.encode_batch_fast(texts, add_special_tokens=False)

    def _listed(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ids = [e.ids for e in self._encoded(texts)]
        return np.array([len(x) for x in ids], np.int64), np.fromiter(chain.from_iterable(ids), np.uint32)

    def _learn_words(self, new: list[str]) -> None:
        ids = np.array(self._encoded([" ".join(new)])[0].ids, np.uint32)
        cut = np.flatnonzero(self.ends[ids]) + 1
        sizes = np.diff(cut, prepend=0)
        if len(cut) != len(new):  # some word is parted
            sizes, ids = self._listed(new)
        first = self.of_word.append(sizes, ids)
        self.words.update(zip(new, range(first, first + len(new))))

    def _learn(self, new: list[str]) -> None:
        bare = [c for c in new if c.isalpha() and "Σ" not in c]  # whose lower case depends on where it stands
        rest = set(new).difference(bare)
        marked = [c for c in rest if c[-1] in self.marks and c[:-1].isalpha() and "Σ" not in c]
        odd = list(rest.difference(marked))
        lower = [c.lower() for c in bare] + [c[:-1].lower() for c in marked]
        words = list(set(lower).difference(self.words))
        before = self.of_word.rows
        if words:
            self._learn_words(words)
        code = np.fromiter(map(self.words.__getitem__, lower), np.int64, len(lower))
        size = self.of_word.size[code].astype(np.int64)
        whole_size = size.copy()
        whole_size[len(bare) :] += 1
        ids = np.empty(int(whole_size.sum()), np.uint32)
        ends = np.cumsum(whole_size)[len(bare) :] - 1
        inside = np.ones(len(ids), bool)
        inside[ends] = False
        ids[inside] = self.of_word.flat[self.of_word.places(code, size)]
        ids[ends] = [self.marks[c[-1]] for c in marked]
        odd_size, odd_ids = self._listed(odd)
        first = self.of_chunk.append(np.concatenate((whole_size, odd_size)), np.concatenate((ids, odd_ids)))
        self.chunks.update(zip(chain(bare, marked, odd), range(first, first + len(new))))
        if len(self.words) > self.remembered_words:
            for w in words:
                del self.words[w]
            self.of_word.cut(before)

    def __call__(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, and where each text's begin (with the end of the last)."""
        parts = pc.ascii_split_whitespace(texts)
        coded = parts.flatten().dictionary_encode()
        found = coded.dictionary.to_pylist()
        self.chunks.setdefault("", -1)
        code = np.fromiter(map(self.chunks.get, found, repeat(-2)), np.int64, len(found))
        unknown = np.flatnonzero(code == -2)
        new = [found[i] for i in unknown.tolist()]
        each = coded.indices.to_numpy(zero_copy_only=False)
        # chunks met again are kept while there is room, the others go when it is too much
        again = unknown[np.bincount(each, minlength=len(found))[unknown] > 1][: max(0, self.remembered - len(self.chunks))]
        kept = {found[i] for i in again.tolist()}
        once = [c for c in new if c not in kept]
        if kept:
            self._learn(list(kept))
        before = self.of_chunk.rows
        if once:
            self._learn(once)
        code[unknown] = np.fromiter(map(self.chunks.__getitem__, new), np.int64, len(new))
        size = np.where(code < 0, 0, self.of_chunk.size[code]).astype(np.int64)
        sizes = size[each]
        ids = self.of_chunk.flat[self.of_chunk.places(code[each], sizes)]
        upto = np.append(0, np.cumsum(sizes))
        offsets = parts.offsets.to_numpy() - parts.offsets[0].as_py()
        if len(self.chunks) > self.remembered:
            for c in once:
                del self.chunks[c]
            self.of_chunk.cut(before)
        return ids, upto[offsets]


_ENCODERS: dict[tuple[str, int], ChunkEncoder] = {}


def _encoder(path: str, remembered: int) -> ChunkEncoder:
    if (path, remembered) not in _ENCODERS:
        _ENCODERS.clear()  # a worker keeps one
        _ENCODERS[path, remembered] = ChunkEncoder(path, remembered, remembered)
    return _ENCODERS[path, remembered]


def _together(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.RecordBatch]:
    """Batches joined up to so many bytes."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        if batch.num_rows:
            held.append(batch)
            size += batch.nbytes
        if size >= most:
            yield from pa.Table.from_batches(held).combine_chunks().to_batches()
            held, size = [], 0
    if held:
        yield from pa.Table.from_batches(held).combine_chunks().to_batches()


def token_pieces(docs: DataFrame, path: str, limit: int = 4096, end_id: int = 1, id_col: str = "doc_id", text: str = "text", with_ids: bool = False, id_bytes: int = 4, together: int = TOGETHER, remembered: int = REMEMBERED) -> DataFrame:
    """One row a piece: id, piece (from 0), start, length, ids_crc32 (of 32-bit ids) and, if asked for, ids (little-endian, of id_bytes
    bytes each: 2 if the vocabulary has at most 65536 entries, else 4).

    A document's ids are its tokens and then end_id; only documents of more than limit ids are cut. Null and empty texts
    are one piece of the end id; repeated rows give their pieces each; an empty table gives no rows. Scan only.
    A worker encodes together bytes of text at once and remembers so many chunks: less memory for more time.
    """
    small_batches(docs.sparkSession)
    kind = {2: "<u2", 4: "<u4"}[id_bytes]
    if id_bytes == 2 and tokenizer(path).get_vocab_size() > 1 << 16:
        raise ValueError("this vocabulary needs 4 bytes an id")
    id_type = docs.schema[id_col].dataType.simpleString()

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = _encoder(path, remembered)
        for batch in _together(batches, together):
            ids, offsets = encode(batch.column(1))
            sizes = np.diff(offsets) + 1
            last = np.cumsum(sizes) - 1
            all_ids = np.full(int(sizes.sum()), end_id, "<u4")
            inside = np.ones(len(all_ids), bool)
            inside[last] = False
            all_ids[inside] = ids
            count = -(-sizes // limit)
            row = np.repeat(np.arange(len(sizes)), count)
            piece = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
            start = piece * limit
            length = np.minimum(sizes[row] - start, limit)
            at = (last - sizes + 1)[row] + start
            crcs = [zlib.crc32(all_ids[a:b]) for a, b in zip(at.tolist(), (at + length).tolist())]
            cols = [batch.column(0).take(pa.array(row)), pa.array(piece.astype(np.int32)), pa.array(start), pa.array(length), pa.array(crcs, pa.int64())]
            if with_ids:
                ends = np.append(at, len(all_ids)).astype(np.int64) * id_bytes  # pieces lie one behind the other
                narrow = all_ids.astype(kind).tobytes()
                cols.append(pa.Array.from_buffers(pa.large_binary(), len(row), [None, pa.py_buffer(ends), pa.py_buffer(narrow)]).cast(pa.binary()))
            yield pa.RecordBatch.from_arrays(cols, names=[id_col, "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids)
            trim()

    schema = f"`{id_col}` {id_type}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    return docs.select(F.col(id_col), whole(text)).mapInArrow(pieces, schema)
