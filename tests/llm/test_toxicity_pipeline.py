import random
import zlib

import numpy as np
from fixtures import SCHEMA, frame, rows, with_extra, words
from test_dedup_mix import components, expected_lines, expected_mix
from test_tokens import WORD

import corpus_pipeline
from orbitguard.llm import tokens, toxicity
from orbitguard.llm.common import held_out, table
from orbitguard.plans.iterate import shared_folder
from pyspark.sql import functions as F


def test_held_out_accuracy(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = table(spark, d), table(spark, d, "labels")
    model = toxicity.fit(docs, labels)
    got = toxicity.score_documents(docs, model).join(labels, "doc_id").filter(held_out(F.col("doc_id"))).select("score", "predicted", "toxic").toPandas()
    hit, said = ((got.predicted == 1) & (got.toxic == 1)).sum(), (got.predicted == 1).sum()
    # a few hundred toxic rows to learn from, and forms that they do not have; with thousands both are 1 (README)
    assert hit >= 0.85 * (got.toxic == 1).sum() and hit >= 0.85 * said
    pos, neg = got.score[got.toxic == 1].to_numpy(), got.score[got.toxic == 0].to_numpy()
    assert np.mean(pos[:, None] > neg[None]) > 0.95


def test_scores_of_odd_rows(spark):
    rng = random.Random(1)
    texts = [words(rng, 30) + (" vile nasty" if i % 2 else "") for i in range(80)]
    model = toxicity.train(texts, [i % 2 for i in range(80)], ["en"] * 80)
    got = toxicity.score_documents(with_extra(frame(spark)), model).collect()
    assert len(got) == len(rows()) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    assert len({r.score for r in got if not (r.text or "").strip()}) == 1
    assert model.scores(["so VILE, nasty"])[0] > 0.5 > model.scores(["w1 w2 w3"])[0]
    assert toxicity.score_documents(frame(spark, []), model).count() == 0
    one = toxicity.train(["a", "b"], [0, 0])
    assert one.scores(["a", ""]).tolist() == [0.0, 0.0] and toxicity.train([], []).scores(["x"]).tolist() == [0.0]


def plain_score(model, text):
    """One text, one filter and one place at a time, zeros behind the last word."""
    index = {int(h): i + 1 for i, h in enumerate(model.rows)}
    x = [sum(model.embed[index.get(int(h), 0)].astype(float) for h in hs) for hs in toxicity.hashed(toxicity.split_words(text))]
    size, total, k = len(x) + toxicity.PAD, float(model.out[-1]) + model.shift, 0
    x += [np.zeros(toxicity.DIM)] * toxicity.PAD
    for w, f in zip(toxicity.WIDTHS, model.filters):
        for c in range(toxicity.FILTERS):
            best = max(sum(float(x[a + j] @ f[j, :, c]) for j in range(w)) for a in range(size - w + 1))
            total += max(best + float(model.bias[k]), 0) * float(model.out[k])
            k += 1
    return 1 / (1 + np.exp(-total))


def test_scores_equal_plain_convolution():
    rng = random.Random(4)
    texts = [words(rng, 30) + (" vile nasty" if i % 2 else "") for i in range(80)]
    model = toxicity.train(texts, [i % 2 for i in range(80)], ["en"] * 80)
    assert not model.embed[0].any()  # padding and unknown features add nothing
    odd = ["", " ", "vile", "so vile", "nasty w1 w2", "w1 " * 50 + "vile", "unknown words only", *texts[:10]]
    assert np.allclose(model.scores(odd), [plain_score(model, t) for t in odd], atol=1e-4)


def test_pipeline_equals_brute_force(spark):
    rng = random.Random(8)
    data = [r for r in rows() if r[0] is not None]
    data = list(dict.fromkeys(data))
    labels = []
    for i in range(300, 420):
        toxic = i % 3 == 0
        t = words(rng, 40, 3000) + (" vile nasty rotten" if toxic else "")
        data.append((i, t, "en", rng.choice("abc"), len(t)))
        labels.append((i, i % 2, int(toxic)))
    d = shared_folder(spark, "tables")
    spark.createDataFrame(data, SCHEMA).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    model = toxicity.fit(table(spark, d), table(spark, d, "labels"))
    limit = [model.thresholds.get(r[2] or "", 0.5) for r in data]
    kept = [r for r, s, m in zip(data, model.scores([r[1] or "" for r in data]), limit) if s < m]
    gone = {r[0] for r in data} - {r[0] for r in kept}
    assert gone >= {i for i, _, t in labels if t and zlib.crc32(str(i).encode()) % 5} and not gone & {i for i, _, t in labels if not t}
    text = {i: t for i, _, _, t in expected_lines(kept)}
    kept = [(r[0], text[r[0]], r[2], r[3], len(text[r[0]])) for r in kept]
    comp = components(kept, 80)
    kept = [r for r in kept if comp[r[0]] == r[0]]
    copies = {}
    for i, n, _, _, taken in expected_mix(kept, {i: q for i, q, _ in labels}):
        copies[i] = taken // n if n else None
    tok, want = tokens.tokenizer(WORD), []
    for r in kept:
        ids = tok.encode(r[1] or "", add_special_tokens=False).ids + [1]
        if copies[r[0]]:
            want += [(r[0], p, len(ids[a : a + 4096]), zlib.crc32(np.array(ids[a : a + 4096], "<u4").tobytes())) for p, a in enumerate(range(0, len(ids), 4096))] * copies[r[0]]
    got = corpus_pipeline.run(spark, d).collect()
    sized = {r[0] for r in kept if copies[r[0]] is not None}
    assert sorted((r.doc_id, r.piece, r.length, r.ids_crc32) for r in got if r.doc_id in sized) == sorted(want)
    bins = {}
    for r in got:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert all(sum(n for _, n in b) <= 4096 for b in bins.values())
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line dedup", "near dedup", "mixing", "packing"]
