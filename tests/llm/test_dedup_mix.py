import hashlib
import math
import random
import re
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F
from fixtures import SCHEMA, frame, rows, with_extra, words

from orbitguard.llm import line_dedup, mixing, near_dedup, suffix_dedup
from orbitguard.llm.suffix_sort import deep_shallow_sort

TR = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


# ---------------------------------------------------------------- near duplicates

def shingle_set(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(TR))
    return frozenset([tuple(w)] if 0 < len(w) < 5 else [tuple(w[i : i + 5]) for i in range(len(w) - 4)])


def components(data, percent):
    sets = [(r[0], shingle_set(r[1])) for r in data if r[0] is not None]
    up = {i: i for i, _ in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a and b and 100 * len(a & b) >= percent * len(a | b):
                x, y = sorted((find(i), find(j)))
                up[y] = x
    return {i: find(i) for i in up}


def families(seed=1):
    """A base text with copies at very different distances, among them many that only the base links."""
    rng = random.Random(seed)
    out = []
    for f in range(3):
        base = words(rng, 60 + 40 * f, 10_000).split(" ")
        for c in range(40):
            t = list(base)
            for _ in range(rng.choice([0, 1, 1, 2, 3, 4, 6])):
                t[rng.randrange(len(t))] = f"new{rng.randrange(30)}"
            out.append((1000 * f + c, " ".join(t), "en", "a", 1))
    rng.shuffle(out)
    return out


@pytest.mark.parametrize("data, percent", [(rows(), 85), (families(), 85), (families(2), 80), ([], 85), ([(None, "a b c d e f", None, None, 1), (7, None, None, None, 1)], 85)])
def test_near_components(spark, data, percent):
    got = near_dedup.near_duplicates(with_extra(frame(spark, data)), percent, 64).collect()
    want = components(data, percent)
    assert len(got) == len(data)
    for r in got:
        if r.doc_id is None:
            assert r.component_id is None and r.kept
        else:
            assert (r.component_id, r.kept) == (want[r.doc_id], want[r.doc_id] == r.doc_id)
    sizes = {r[0]: len(shingle_set(r[1])) for r in data}
    assert all(r.n_shingles == sizes[r.doc_id] for r in got)


def pairs_of_texts(seed=4, pairs=40):
    """Texts that each link with one other only."""
    rng = random.Random(seed)
    out = []
    for p in range(pairs):
        base = words(rng, 60, 100_000).split(" ")
        out += [(2 * p, " ".join(base), "en", "a", 1), (2 * p + 1, " ".join([*base, "more"]), "en", "a", 1)]
    return out


def many_of_one_id():
    """Ids that repeat with other texts, with empty texts and with the least and greatest numbers."""
    own = pairs_of_texts(8, 12)
    out = [*own, *own[:6]]
    out += [(own[0][0], own[5][1], "en", "a", 1), (own[0][0], None, "en", "a", 1), (2**63 - 1, own[8][1], "en", "a", 1), (2**63 - 1, own[10][1], "en", "a", 1)]
    out += [(-(2**63), own[13][1] + " x y", "en", "a", 1), (-(2**63), own[15][1], "en", "a", 1), (-5, "", "en", "a", 1), (-5, "", "en", "a", 1)]
    return out


@pytest.mark.parametrize("data, percent, bands", [(pairs_of_texts() * 2, 85, 48), (many_of_one_id(), 80, 64), (families(3) * 2, 80, 64)])
def test_near_components_of_repeated_rows(spark, data, percent, bands):
    got = near_dedup.near_duplicates(with_extra(frame(spark, data)), percent, bands).collect()
    want = components(data, percent)
    assert len(got) == len(data)
    assert sorted((r.doc_id, r.component_id, r.kept) for r in got) == sorted((r[0], want[r[0]], want[r[0]] == r[0]) for r in data)


def short_pairs(percent, seed=6, pairs=60):
    """Short texts, each with a copy that has a word more or another one at an end and is just within the threshold."""
    rng = random.Random(seed)
    out = []
    for p in range(pairs):
        least = 4 if percent == 80 else 6
        w = [f"s{rng.randrange(10**9)}" for _ in range(4 + least + p % 3)]
        out += [(2 * p, " ".join(w), "en", "a", 1), (2 * p + 1, " ".join([*w, "end"] if p % 2 else ["start", *w]), "en", "a", 1)]
    for p in range(pairs):
        w = [f"t{rng.randrange(10**9)}" for _ in range(4 + (9 if percent == 80 else 13))]
        out += [(1000 + 2 * p, " ".join(w), "en", "a", 1), (1001 + 2 * p, " ".join([*w[:-1], "end"]), "en", "a", 1)]
    return out


@pytest.mark.parametrize("percent, bands", [(85, 48), (80, 64)])
def test_near_components_of_short_texts(spark, percent, bands):
    data = short_pairs(percent)
    got = near_dedup.near_duplicates(frame(spark, data), percent, bands).collect()
    want = components(data, percent)
    assert len(set(want.values())) == len(data) // 2
    assert {r.doc_id: r.component_id for r in got} == want


@pytest.mark.parametrize("bands, sets", [(48, (6, 7, 6)), (48, (7, 8, 7)), (48, (13, 13, 12)), (64, (4, 5, 4)), (64, (5, 6, 5)), (64, (9, 9, 8)), (64, (8, 10, 8))])
def test_small_sets_share_a_band(bands, sets):
    rng, (n, m, both), sketches = np.random.default_rng(11), sets, ([], [])
    for _ in range(1000):
        u = rng.integers(0, 2**64, n + m - both, dtype=np.uint64)
        for x, s in zip(sketches, (u[:n], u[n - both :])):
            x.append(near_dedup.registers(np.sort(s)))
    a, b = (near_dedup.band_keys(np.stack(x), bands) for x in sketches)
    assert (a == b).any(axis=1).sum() >= 999


def test_estimate_is_corrected():
    rng = np.random.default_rng(3)
    errors = []
    for _ in range(40):
        both, a, b = (rng.integers(0, 2**63, n).astype(np.uint64) * np.uint64(2) + np.uint64(1) for n in (3000, 600, 900))
        x, y = np.unique(np.concatenate((both, a))), np.unique(np.concatenate((both, b)))
        errors.append(near_dedup.estimate(near_dedup.registers(x), near_dedup.registers(y), len(x), len(y))[0] - 3000 / 4500)
    assert abs(np.mean(errors)) < 0.01
    x, y = (np.unique(rng.integers(0, 2**63, 50_000).astype(np.uint64) * np.uint64(2)) for _ in range(2))
    assert near_dedup.estimate(near_dedup.registers(x), near_dedup.registers(y), len(x), len(y))[0] < 0.02


# ---------------------------------------------------------------- lines

def expected_lines(data):
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate(TR)
    held = defaultdict(set)
    for r in data:
        for line in (r[1] or "").split("\n"):
            if len(key(line)) >= 20:
                held[key(line)].add(r[0])
    out = []
    for r in data:
        lines = (r[1] or "").split("\n")
        kept = [x for x in lines if not (len(key(x)) >= 20 and len(held[key(x)]) >= 3 and r[0] < max(held[key(x)]))]
        out.append((r[0], len(lines), len(lines) - len(kept), "\n".join(kept)))
    return sorted(out)


def test_line_dedup(spark):
    shared = "This is a line which is long enough."
    data = [*rows(), *[(100 + i, f"{shared}\n" * 130 + f"own {i}\n" + shared.upper() + " ", "en", "a", 1) for i in range(5)], (200, shared, None, None, 1)]
    got = line_dedup.dedup_lines(with_extra(frame(spark, data))).collect()
    assert sorted((r.doc_id, r.n_lines, r.n_dropped, r.kept_text) for r in got) == expected_lines(data)
    assert line_dedup.dedup_lines(frame(spark, [])).count() == 0
    for heavy in (0, 3):  # every repeated hash, and some, dealt by document
        again = line_dedup.dedup_lines(frame(spark, data), heavy=heavy, sampled=1).collect()
        assert sorted((r.doc_id, r.n_lines, r.n_dropped, r.kept_text) for r in again) == expected_lines(data)
    odd = [(None, shared, None, None, 1)] * 3 + [(1, shared, None, None, 1), (2, shared, None, None, 1)]
    assert all(r.n_dropped == 0 for r in line_dedup.dedup_lines(frame(spark, odd)).collect())


def test_line_dedup_is_one_pass_over_sorted_ranges(spark):
    lines = line_dedup.hashed_lines(spark.createDataFrame([(1, "a line that is long enough\n" * 3)], "id long, text string"), 20)
    plan = line_dedup.streamed(line_dedup.dealt_lines(line_dedup.tabled(lines, "lines"))).select("id", "pos", "docs", "last_id", "first")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("rangepartitioning") >= 1 and "hashpartitioning" not in plan and "Window" in plan and "id" in plan.split("Sort [")[1].split("]")[0]


def test_line_dedup_of_clashing_names_and_many_lines(spark):
    shared = "This is a line which is long enough."
    docs = spark.createDataFrame([(i, f"{shared}\n" * 100_000 + "x", 7) for i in range(3)], "doc_id long, text string, _v int")
    for c in ("_lines", "_bits", "_id", "id", "v", "lines", "row", "dropped", "part"):
        docs = docs.withColumn(c, F.lit(c))
    got = line_dedup.dedup_lines(docs).collect()
    assert [x[:1] for x in sorted((r.n_dropped, r.doc_id) for r in got)] == [(0,), (100_000,), (100_000,)]
    assert all(r._lines == "_lines" and r.row == "row" and r.v == "v" and r._v == 7 for r in got)
    assert {r.kept_text for r in got if r.doc_id < 2} == {"x"}


# ---------------------------------------------------------------- byte strings

def expected_removal(data, span):
    first = {}
    for i, t in sorted(((r[0], r[1] or "") for r in data if r[0] is not None), key=lambda x: x[0]):
        b = t.encode()
        for s in range(len(b) - span + 1):
            first.setdefault(b[s : s + span], i)
    out = []
    for r in data:
        b = (r[1] or "").encode()
        gone = bytearray(len(b))
        for s in range(len(b) - span + 1):
            if r[0] is not None and first[b[s : s + span]] < r[0]:
                gone[s : s + span] = b"\1" * span
        out.append((r[0], len(b), sum(gone), len(re.findall(b"\1+", bytes(gone))), bytes(x for x, g in zip(b, gone) if not g)))
    return sorted(out, key=str)


@pytest.mark.parametrize("span, gram", [(50, 20), (24, 8)])
def test_repeats(spark, span, gram):
    rng = random.Random(9)
    passage = words(rng, 40, 3000)
    data = [*rows(), *[(60 + i, words(rng, i, 9000) + passage[i : 150 + i] + "ß" * i + words(rng, 5, 9000), "en", "a", 1) for i in range(12)], (90, "ab" * 200, None, None, 1), (91, "ba" * 150 + "c", None, None, 1), (None, passage, None, None, 1)]
    got = suffix_dedup.remove_repeats(with_extra(frame(spark, data)), span=span, gram=gram).collect()
    assert sorted(((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in got), key=str) == expected_removal(data, span)
    assert suffix_dedup.remove_repeats(frame(spark, [])).count() == 0


@pytest.mark.parametrize("dealing", [{"bits": 3}, {"many": 0, "sampled": 1}, {"bits": 6, "many": 0, "sampled": 1}])
def test_repeats_do_not_depend_on_hashes(spark, dealing):
    """Hashes of few bits, so that nearly everything collides, and every gram taken for hot: the bytes decide all the same."""
    rng = random.Random(10)
    passage = words(rng, 40, 3000)
    data = [*rows()[:30], *[(60 + i, words(rng, i, 9000) + passage[i : 150 + i] + words(rng, 5, 9000), "en", "a", 1) for i in range(12)], (90, "ab" * 200, None, None, 1), (91, "ba" * 150 + "c", None, None, 1)]
    docs = frame(spark, data).coalesce(2)
    for c in ("spans", "row", "id", "v", "found", "marks"):
        docs = docs.withColumn(c, F.lit(c))
    got = suffix_dedup.remove_repeats(docs, **dealing).collect()
    assert sorted(((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in got), key=str) == expected_removal(data, 50)
    assert all(r.spans == "spans" and r.row == "row" for r in got)


def test_deep_shallow_sort():
    for trial in range(40):
        rng = random.Random(trial)
        alpha = b"ab" if trial % 2 else b"abcdefgh "
        base = bytes(rng.choice(alpha) for _ in range(300))
        t = base + base[20:200] + b"x" + base[100:260]
        length, shallow = rng.choice((5, 8, 13, 50)), rng.choice((8, 24, 40))
        st = np.array(rng.sample(range(len(t) - length + 1), 150))
        order, cls = deep_shallow_sort(t, st, length, shallow)
        got = [t[st[i] : st[i] + length] for i in order]
        assert got == sorted(got) and len(got) == 150
        assert all((a == b) == (x == y) for a, b, x, y in zip(got, got[1:], cls, cls[1:]))
        apart = np.sort(np.array(rng.choices(range(9), k=150)))
        order, cls = deep_shallow_sort(t, st, length, shallow, apart=apart)
        got = [(apart[i], t[st[i] : st[i] + length]) for i in order]
        assert got == sorted(got) and all((a == b) == (x == y) for a, b, x, y in zip(got, got[1:], cls, cls[1:]))


# ---------------------------------------------------------------- mixing

def expected_mix(data, quality=None):
    size = [len(re.findall(r"[^\x20\x09-\x0D]+", r[1] or "")) for r in data]
    sources = sorted({r[3] for r in data}, key=lambda s: (s is None, (s or "").encode()))
    total = {s: sum(n for r, n in zip(data, size) if r[3] == s) for s in sources}
    weight = {s: i % 3 + 1 for i, s in enumerate(sources)}
    target, left, open_ = {}, float(sum(size)), set(sources)
    while open_:  # what is above its cap stops there, the rest is shared anew
        level = left / sum(weight[s] for s in open_)
        above = {s for s in open_ if level * weight[s] > 3 * total[s]}
        if not above:
            target |= {s: level * weight[s] for s in open_}
            break
        for s in above:
            target[s] = 3.0 * total[s]
            left -= target[s]
        open_ -= above
    out = []
    for s in sources:
        own = []
        for r, n in zip(data, size):
            if r[3] == s:
                u = (int(hashlib.md5(f"mix:{'' if r[0] is None else r[0]}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52
                own.append((-math.log(u) / (1 + quality[r[0]] if quality and r[0] in quality else 1.5), r[0], n))
        epochs = math.floor(target[s] / total[s] + 1e-12) if total[s] else 0
        rest, upto = target[s] - epochs * total[s], 0
        for _, i, n in sorted(own, key=lambda x: (x[0], -1 if x[1] is None else x[1], x[2])):
            upto += n
            out.append((i, n, total[s], round(target[s], 6), n * min(3, epochs + (2 * rest >= 2 * upto - n))))
    return sorted(out, key=str)


def test_mixing(spark):
    data = rows()
    quality = {r[0]: r[0] % 2 for r in data if r[0] is not None and r[0] % 3}
    labels = [(i, q) for i, q in quality.items()] + [(7, 0), (9, None), (None, 1), (11, 5)]
    quality[7] = 1
    weights = mixing.quality_weights(spark.createDataFrame(labels, "doc_id long, quality int"))
    got = mixing.mix_sources(with_extra(frame(spark, data)), weights=weights).collect()
    assert sorted(((r.doc_id, r["size"], r.source_size, round(r.target, 6), r.taken) for r in got), key=str) == expected_mix(data, quality)
    got = mixing.mix_sources(with_extra(frame(spark, data)).drop("taken")).collect()
    assert sorted(((r.doc_id, r["size"], r.source_size, round(r.target, 6), r.taken) for r in got), key=str) == expected_mix(data)
    by = defaultdict(list)
    for r in got:
        assert r.taken <= 3 * r["size"]
        by[r.source].append(r)
    for s, own in by.items():
        assert abs(sum(r.taken for r in own) - own[0].target) <= max(r["size"] for r in own) / 2 + 1e-6
    assert mixing.mix_sources(frame(spark, [])).count() == 0
    assert all(r.taken == 0 for r in mixing.mix_sources(frame(spark, data[:3])).collect())
    clash = frame(spark, data)
    for c in ("_id", "_v", "_w", "id", "v", "row", "n", "its_id", "copies", "col"):
        clash = clash.withColumn(c, F.lit(c))
    found = mixing.mixed_documents(clash)
    assert found.columns == clash.columns and all(r._id == "_id" and r.copies == "copies" and r.row == "row" for r in found.collect())
    docs = mixing.mixed_documents(frame(spark, data))
    assert docs.columns == [x.split()[0] for x in SCHEMA.split(", ")]
    copies = defaultdict(int)
    for r in got:
        copies[r.doc_id] += r.copies
    seen = defaultdict(int)
    for r in docs.collect():
        seen[r.doc_id] += 1
    assert dict(seen) == {i: n for i, n in copies.items() if n}


def test_near_dedup_broadcasts_ids_alone(spark, monkeypatch):
    """What goes through the driver is one column of distinct ids, however many pairs there are."""
    sent = []
    monkeypatch.setattr(near_dedup, "broadcast_if_small", lambda df, *a: sent.append((df.columns, df.count())) or df)
    words = "a b c d e f g h i j k l m n o p q r s t u v w x y z".split()
    docs = spark.createDataFrame([(i, " ".join(words)) for i in range(6)] + [(6, "other words than those of all the rest")], "doc_id long, text string")
    pairs = spark.createDataFrame([(a, b) for a in range(6) for b in range(a + 1, 7)], "a long, b long")
    got = near_dedup.confirmed(docs, pairs, 85, "doc_id", "text")
    assert sent == [(["b"], 7)]
    assert sorted(map(tuple, got.collect())) == [(a, b) for a in range(6) for b in range(a + 1, 6)]
