"""The ways that large inputs take, forced on small ones, against the plain ways and brute force."""

import math
import random

import pytest
from brute import orbits as brute_orbits
from pyspark.sql import functions as F

from orbitguard.operators import anonymize, exact, partition, sample, structure, utility
from orbitguard.operators.exact import exact_orbits, isomorphism, local_orbits
from orbitguard.operators.profile import profiles
from orbitguard.plans.iterate import running_sum_by
from orbitguard.sources.graph import edges_graph


def random_edges(seed, n, m):
    rng = random.Random(seed)
    return sorted({(min(a, b), max(a, b)) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(m)) if a != b})


def test_running_sum_in_two_levels(spark):
    rng = random.Random(1)
    rows = [(rng.choice("ab"), i, rng.randrange(9)) for i in range(300)]
    df = spark.createDataFrame(rows, "k string, i int, w int").repartition(5)
    for limit in (0, 10_000):
        got = {(r.k, r.i): r.s for r in running_sum_by(df, ["k"], ["i"], F.col("w"), "s", limit).collect()}
        assert got == {(k, i): sum(w for q, j, w in rows if q == k and j < i) for k, i, _ in rows}
        every = {r.i: r.s for r in running_sum_by(df, [], [F.desc("i")], F.lit(1), "s", limit).collect()}
        assert every == {i: 299 - i for i in range(300)}


def test_flat_ids_are_dense_for_any_ids(spark):
    big = 2**62
    g = edges_graph(spark, [(big, big + 2), (big + 2, big + 5), (-big, big)])
    cells = partition.refine(g)
    anon = anonymize.k_symmetrize(g, cells, 3)
    pub, own = anon.flat()
    ids = sorted(r.id for r in pub.vertices.collect())
    assert ids == list(range(anon.vertices.count())) and pub.edges.count() == anon.edges.count()
    size = {r.cell: r.n for r in own.groupBy("cell").agg(F.count("*").alias("n")).collect()}
    assert min(size.values()) >= 3 and all(c in ids for c in size)


def test_many_copies_keep_their_ids(spark):
    v = spark.createDataFrame([(0, i, c, i) for i in (1, 2) for c in range(1500)], "sample_id int, id long, copy int, cell long")
    e = spark.createDataFrame([(0, 1, c, 2, c) for c in range(1500)], "sample_id int, src long, src_copy int, dst long, dst_copy int")
    fv, fe = sample.Samples(v, e).flat()
    assert fv.distinct().count() == 3000 and fe.distinct().count() == 1500
    far = v.withColumn("id", F.col("id") + F.lit(2**60))
    with pytest.raises(OverflowError):
        sample.Samples(far, e).flat()


def test_profiles_agree_in_one_task_and_set_at_a_time(spark):
    rows = [(s, a, b) for s in range(3) for a, b in random_edges(s, 40, 45 + 20 * s)]
    v = spark.createDataFrame([(s, i) for s in range(3) for i in range(42)], "sample_id int, id long")
    e = spark.createDataFrame(rows, "sample_id int, src long, dst long")
    plain = lambda df: sorted((r.sample_id, r.property, round(r.value, 6), round(r.n, 9)) for r in df.collect())
    here, there = plain(profiles(v, e, 150)), plain(profiles(v, e, 150, local_rows=0))
    assert here == there and {p for _, p, *_ in here} == {"degree", "path", "clustering", "resilience"}
    one = profiles(v.filter("sample_id = 0").drop("sample_id"), e.filter("sample_id = 0").drop("sample_id"), 150)
    assert sorted((0, r.property, round(r.value, 6), round(r.n, 9)) for r in one.collect()) == [x for x in here if x[0] == 0]


def test_path_lengths_against_brute_force(spark):
    edges = random_edges(7, 60, 70)
    g = edges_graph(spark, edges, list(range(60)))
    near = {i: set() for i in range(60)}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)

    def hops(a, b):
        front, seen, d = {a}, {a}, 0
        while front:
            if b in front:
                return d
            front = set().union(*(near[x] for x in front)) - seen
            seen |= front
            d += 1
        return -1

    found = utility.path_lengths(g.vertices, g.edges, 200).collect()
    assert len(found) == 200 and all(r.value == hops(r.a, r.b) for r in found) and any(r.value == -1 for r in found)


def test_ks_against_brute_force(spark):
    rng = random.Random(2)
    own = {v: rng.randrange(1, 9) for v in rng.sample(range(30), 12)}
    rows = [(s, p, float(v), rng.randrange(1, 9)) for s in range(4) for p in "xy" for v in rng.sample(range(40), 8)]
    o = spark.createDataFrame([(p, float(v), n) for p in "xy" for v, n in own.items()], "property string, value double, n long")
    got = {(r.sample_id, r.property): r.ks for r in utility.ks(spark.createDataFrame(rows, "sample_id int, property string, value double, n long"), o, ["sample_id", "property"]).collect()}

    def cdf(d, x):
        return sum(n for v, n in d.items() if v <= x) / sum(d.values())

    for s in range(4):
        for p in "xy":
            mine = {v: n for i, q, v, n in rows if (i, q) == (s, p)}
            assert abs(got[s, p] - max(abs(cdf(mine, x) - cdf(own, x)) for x in range(41))) < 1e-8


def test_a_hub_does_not_meet_in_one_task(spark, monkeypatch):
    leaves = 200_000
    star = spark.range(1, leaves + 1).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"))
    comp = structure.contracted_components(star.unionByName(spark.range(1).select((F.col("id") + leaves).alias("src"), (F.col("id") + leaves + 1).alias("dst"))))
    assert comp.filter("comp = 0").count() == leaves + 2
    monkeypatch.setattr(structure, "HEAVY", 3)
    skewed = spark.createDataFrame([(1, i) for i in range(50)] + [(2, 0)], "k long, i int")
    plan = structure.looked_up(skewed, "k", spark.createDataFrame([(1, 10), (2, 20), (3, 30)], "k long, v long"), 51)
    assert sorted((r.k, r.i, r.v) for r in plan.collect()) == sorted([(1, i, 10) for i in range(50)] + [(2, 0, 20)])
    assert "BroadcastHashJoin" in plan._jdf.queryExecution().executedPlan().toString()


def gadgets(n):
    """A hub with n joints; at each a five-cycle that has a mirror image, so a search chooses n times."""
    edges = [(-1, 10 * i) for i in range(n)]
    for i in range(n):
        edges += [(10 * i, 10 * i + 1), (10 * i, 10 * i + 2), (10 * i + 1, 10 * i + 3), (10 * i + 2, 10 * i + 4), (10 * i + 3, 10 * i + 4)]
    return edges


def adjacency(edges):
    out = {}
    for a, b in edges:
        out.setdefault(a, []).append(b)
        out.setdefault(b, []).append(a)
    return out


def test_deep_searches_end(spark):
    n = 1060  # 5300 vertices; a call a choice would be too deep
    found, complete = exact_orbits(edges_graph(spark, gadgets(n)))
    assert complete
    cells = {r.id: r.cell for r in found.collect()}
    # all joints are alike, every five-cycle can be mirrored
    assert len(cells) == 5 * n + 1 and cells == {v: -1 if v < 0 else {0: 0, 1: 1, 2: 1, 3: 3, 4: 3}[v % 10] for v in cells}
    a = adjacency(gadgets(300))
    b = {v + 7: [w + 7 for w in ws] for v, ws in a.items()}
    f = isomorphism(a, b, dict.fromkeys(a, 0), dict.fromkeys(b, 0))
    assert f is not None and all(sorted(f[w] for w in ws) == sorted(b[f[v]]) for v, ws in a.items())
    with pytest.raises(exact.TooHard):
        local_orbits(a, dict.fromkeys(a, 0), most=1000)


def test_alike_components_meet_a_representative(spark):
    """Thirty hexagons and as many pairs of triangles: one colour, two kinds of component, each compared in a row of its own."""
    edges = []
    for i in range(30):
        o = 100 * i
        edges += [(o + j, o + (j + 1) % 6) for j in range(6)] + [(o + 10 + j, o + 10 + (j + 1) % 3) for j in range(3)]
    found, complete = exact_orbits(edges_graph(spark, edges))
    assert complete and {r.cell for r in found.collect()} == {0, 10}


def test_matcher_against_brute_force():
    rng = random.Random(12)
    for _ in range(60):
        n = rng.randint(4, 7)
        edges = [(a, b) for a in range(n) for b in range(a) if rng.random() < rng.choice((0.3, 0.5))]
        adj = {v: [] for v in range(n)} | {}
        for a, b in edges:
            adj[a].append(b)
            adj[b].append(a)
        assert local_orbits(adj, dict.fromkeys(adj, 0)) == brute_orbits(edges, range(n))


def test_space_beyond_the_driver_is_refused(spark):
    stats = spark.range(1000).select(F.col("id").alias("cell"), F.lit(1).cast("long").alias("b_size"), F.lit(5).cast("long").alias("mu"))
    with pytest.raises(ValueError):
        sample.uniform_instances(stats, 10_000_000)
    assert sample.sample_space_size(stats, 1001) == 1000


def test_running_sum_keeps_callers_columns(spark):
    rows = [(i % 3, i, i * 2, i + 1) for i in range(60)]
    df = spark.createDataFrame(rows, "_part int, _at int, _w int, n int")
    for few in (0, 1000):
        got = running_sum_by(df, [], ["_at"], F.col("n"), "before", window_rows=few).collect()
        assert sorted((*r[:4], r.before) for r in got) == sorted((*r, sum(range(1, r[1] + 1))) for r in rows)


def test_space_of_many_cells(spark):
    """Cells times vertices are 180 million with numbers of thousands of digits; steps are few."""
    stats = spark.range(6000).select(F.col("id").alias("cell"), F.lit(1).cast("long").alias("b_size"), F.when(F.col("id") < 5000, 5).otherwise(40).cast("long").alias("mu"))
    assert sample.sample_space_size(stats, 36_000) == math.comb(35_999, 5_999)
    assert sample.sample_space_size(stats, 5000 * 5 + 1000 * 40 - 1, True) == 6000
    drawn = sample.uniform_instances(stats, 36_000)
    assert sum(drawn.values()) == 36_000 and all(1 <= k <= (5 if c < 5000 else 40) for c, k in drawn.items())
    assert [sample.digits(x) for x in (0, 1, 9, 10, 99, 100, 10**4299, 10**4300 - 1, 10**5000, 10**5000 - 1)] == [1, 1, 1, 2, 2, 3, 4300, 4300, 5001, 5000]
