import glob
import zlib

import numpy as np
import pyarrow as pa
import pytest
from fixtures import frame, rows, with_extra

from orbitguard.llm import packing, token_counts, token_ids, tokens
from orbitguard.llm.queries import vocabulary
from orbitguard.plans.iterate import shared_folder

WORD, PIECE = vocabulary("word_bpe_49k.json"), vocabulary("piece_bpe_32k.model")
ODD = ["a  b\tc", "don't İstanbul Ωμέγα ΣΑΣ x<|endoftext|>y", "é́ ﬁ Å Å Ω", "", " ", "a\x1cb c.,d 3.14 x. ..", "日本語 テスト。", "word nbsp em", " lead trail ", "\n\n", "a ▁b ▁▁", "x\ny \nz  ", "<s> </s> <unk>", "\x00\x01", "tab\tand\rreturn"]


def test_counts_equal_the_library():
    ok, single = token_counts.proven(PIECE)
    assert ok and len(single) > 10_000
    sp = token_counts.processor(PIECE)
    texts = ODD + [r[1] or "" for r in rows()]
    for remembered in (10, 10**6):
        count = token_counts.PreTokenCounter(PIECE, ok, single, remembered)
        for _ in range(2):
            assert count(texts) == [len(x) for x in sp.encode(texts)]


def test_count_tokens(spark):
    sp = token_counts.processor(PIECE)
    got = token_counts.count_tokens(with_extra(frame(spark)), PIECE, limit=100).collect()
    assert len(got) == len(rows()) and got[0].taken == "clash"
    for r in got:
        t = r.text or ""
        assert (r.n_bytes, r.n_tokens, r.over_limit) == (len(t.encode()), len(sp.encode(t)), len(sp.encode(t)) > 100)
    assert token_counts.count_tokens(frame(spark, []), PIECE).count() == 0


@pytest.mark.parametrize("remembered", [5, 10**6])
def test_chunk_encoder_equals_the_library(remembered):
    enc, tok = tokens.ChunkEncoder(WORD, remembered, remembered), tokens.tokenizer(WORD)
    texts = ODD + [r[1] or "" for r in rows()]
    for _ in range(2):
        ids, at = enc(pa.array(texts, pa.string()))
        assert [ids[a:b].tolist() for a, b in zip(at, at[1:])] == [e.ids for e in tok.encode_batch(texts, add_special_tokens=False)]


def expected_pieces(limit):
    tok, out = tokens.tokenizer(WORD), []
    for r in rows():
        ids = tok.encode(r[1] or "", add_special_tokens=False).ids + [1]
        for p, a in enumerate(range(0, len(ids), limit)):
            out.append((r[0], p, a, ids[a : a + limit]))
    return sorted(out)


def test_pack_documents(spark):
    got = packing.pack_documents(with_extra(frame(spark)), WORD, 64).collect()
    want = expected_pieces(64)
    assert sorted((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == sorted((d, p, a, len(x), zlib.crc32(np.array(x, "<u4").tobytes())) for d, p, a, x in want)
    bins = {}
    for r in got:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 64
    total = sum(r.length for r in got)
    assert len(bins) <= 1.05 * -(-total // 64) + 1
    assert packing.pack_documents(frame(spark, []), WORD, 64).count() == 0


def test_sum_of_squares_rule():
    """Each placement leaves the least possible sum of squared counts."""
    rng = np.random.default_rng(1)
    for cap in (7, 20):
        items = rng.integers(1, cap + 1, 200)
        where, offset = packing.sum_of_squares(items, cap)
        level, count = {}, {}
        energy = lambda c: sum(v * v for g, v in c.items() if 0 < g < cap)
        for s, b, o in zip(items.tolist(), where.tolist(), offset.tolist()):
            options = []
            for g in [g for g, v in count.items() if v and g >= s] + [cap]:
                c = dict(count)
                if g < cap:
                    c[g] -= 1
                c[g - s] = c.get(g - s, 0) + 1
                options.append(energy(c))
            gap = cap - level.get(b, 0)
            assert level.get(b, 0) == o and gap >= s
            if b in level:
                count[gap] -= 1
            level[b] = o + s
            count[cap - level[b]] = count.get(cap - level[b], 0) + 1
            assert energy(count) == min(options)


def test_feistel_is_a_keyed_permutation():
    for n in (1, 2, 3, 17, 1000, 4097):
        a = token_ids.feistel(np.arange(n), n, 7)
        assert sorted(a.tolist()) == list(range(n))
    assert (token_ids.feistel(np.arange(1000), 1000, 7) != token_ids.feistel(np.arange(1000), 1000, 8)).any()


def test_training_order(spark):
    seqs = tokens.token_pieces(frame(spark), WORD, limit=32, with_ids=True, id_bytes=2)
    path = shared_folder(spark, "order")
    n = token_ids.materialise(seqs, path, 32, per_shard=5, id_bytes=2)
    want = expected_pieces(32)
    got = token_ids.read_slots(spark, path, 32, 2).collect()
    assert n == len(want) == len(got) and sorted(r.slot for r in got) == list(range(n))
    assert sorted((r.doc_id, r.piece, np.frombuffer(r.ids, "<u2").tolist()) for r in got) == sorted((d, p, x) for d, p, _, x in want)
    assert all(r.shard == r.slot // 5 and r.byte_offset == r.slot % 5 * 64 and r.ids_crc32 == zlib.crc32(np.frombuffer(r.ids, "<u2").astype("<u4").tobytes()) for r in got)
    by = {r.slot: (r.doc_id, r.piece) for r in got}
    part = token_ids.read_slots(spark, path, 32, 2, first=7, count=9, with_ids=False).collect()
    assert {r.slot: (r.doc_id, r.piece) for r in part} == {s: by[s] for s in range(7, 16)}
    empty = shared_folder(spark, "none")
    assert token_ids.materialise(tokens.token_pieces(frame(spark, []), WORD, with_ids=True), empty, 32) == 0
    assert token_ids.read_slots(spark, empty, 32).count() == 0


def test_order_is_of_the_data_alone_and_raw_files_resume(spark):
    seqs = tokens.token_pieces(frame(spark), WORD, limit=32, with_ids=True, id_bytes=2)
    kept = shared_folder(spark, "kept")
    seqs.write.parquet(kept)
    seqs, orders = spark.read.parquet(kept), []
    for split in (1, 7):
        path = shared_folder(spark, "order")
        n = token_ids.materialise(seqs.repartition(split, "ids"), path, 32, per_shard=5, id_bytes=2)
        orders.append([(r.slot, r.doc_id, r.piece, bytes(r.ids)) for r in sorted(token_ids.read_slots(spark, path, 32, 2).collect())])
    assert orders[0] == orders[1]
    raw = shared_folder(spark, "raw")
    assert token_ids.export_raw(spark, path, raw, 32, per_shard=5, id_bytes=2, shards_a_file=4) == 20
    for k in range(-(-n // 20)):
        (name,) = glob.glob(f"{raw.removeprefix('file:')}/file={k}/part-*")
        want = [(d, ids) for s, d, _, ids in orders[0] if s // 20 == k]
        with open(name, "rb") as f:
            assert token_ids.read_raw(f, 32, 2, 0, 100) == want
            assert token_ids.read_raw(f, 32, 2, 3, 2) == want[3:5]  # a reader that goes on at its fourth slot


def test_chunks_met_again_are_kept_when_there_are_too_many():
    encode = tokens.ChunkEncoder(WORD, remembered=3)
    texts = pa.array(["often seen often seen. alone1 alone2 alone3 alone4 seen.", "often other seen. lonely often"])
    want = [e.ids for e in tokens.tokenizer(WORD).encode_batch(texts.to_pylist(), add_special_tokens=False)]
    for _ in range(2):
        ids, at = encode(texts)
        assert [ids[a:b].tolist() for a, b in zip(at, at[1:])] == want
        assert {"often", "seen."} <= set(encode.chunks) and len(encode.chunks) <= 3
