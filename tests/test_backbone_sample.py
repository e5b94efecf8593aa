import math
import random
from collections import Counter
from itertools import product

import pytest
from pyspark.sql import functions as F
from test_partition import BOB, FIVE

from orbitguard.operators import anonymize, backbone, partition, sample, utility
from orbitguard.sources.graph import edges_graph


def cells_of(spark, *cells):
    return spark.createDataFrame([(v, min(c)) for c in cells for v in c], "id long, cell long")


def kept(b):
    return {r.id for r in b.cells.collect()}


def test_components_need_equal_outside(spark):
    a = edges_graph(spark, [(0, 1), (0, 2), (0, 3), (0, 4), (1, 2), (3, 4)])
    assert kept(backbone.backbone(a, cells_of(spark, [0], [1, 2, 3, 4]))) == {0, 1, 2}
    b = edges_graph(spark, [(0, 9), (0, 1), (0, 2), (9, 3), (9, 4), (1, 2), (3, 4)])
    assert kept(backbone.backbone(b, cells_of(spark, [0, 9], [1, 2, 3, 4]))) == {0, 9, 1, 2, 3, 4}


def test_modules_survive_in_the_backbone_and_merge_in_the_quotient(spark):
    g = edges_graph(spark, [(0, 1), (0, 2), (1, 3), (1, 4), (2, 5), (2, 6)])
    cells = partition.refine(g)
    assert kept(backbone.backbone(g, cells)) == {0, 1, 2, 3, 5}
    q = backbone.quotient(g, cells)
    assert {(r.cell_a, r.cell_b) for r in q.collect()} == {(0, 1), (1, 3)}
    again = backbone.backbone(g, cells)
    assert kept(backbone.backbone(again.graph, again.cells)) == kept(again)
    assert backbone.uneven_cells(again).isEmpty()


def test_reductions(spark):
    g = edges_graph(spark, [(0, i) for i in range(1, 6)] + [(0, 9), (9, 10)])
    small, left = backbone.reduce_cell(g, partition.refine(g), 1, 2)
    assert {r.id for r in left.collect()} == {0, 1, 2, 9, 10} and small.edges.count() == 4
    v = lambda *x: spark.createDataFrame(list(enumerate(x)), "cell long, instances int")
    a, b = v(1, 3), v(2, 2)
    m, j = backbone.lattice_meet(a, b), backbone.lattice_join(a, b)
    assert {r.cell: r.instances for r in m.collect()} == {0: 1, 1: 2} and {r.cell: r.instances for r in j.collect()} == {0: 2, 1: 3}
    assert backbone.reduction_le(m, a) and backbone.reduction_le(b, j) and not backbone.reduction_le(a, b)


def published(spark, edges, k):
    g = edges_graph(spark, edges)
    pub, cells = anonymize.k_symmetrize(g, partition.refine(g), k).flat()
    return g, pub.stored(), cells.cache()


@pytest.mark.parametrize("cap", ["subgraph", "printed"])
def test_exact_samples(spark, cap):
    g, pub, cells = published(spark, FIVE, 3)
    p = sample.published_weights(pub, cells)
    s = sample.sample_exact(pub, cells, 8, p, samples=5, cap=cap)
    size = Counter(r.sample_id for r in s.vertices.collect())
    assert len(size) == 5 and all(8 <= n < 8 + 2 for n in size.values())
    again = sample.sample_exact(pub, cells, 8, p, samples=5, cap=cap)
    assert sorted(again.edges.collect()) == sorted(s.edges.collect())
    few = sample.sample_exact(pub, cells, 1, p)  # never less than the backbone
    assert few.vertices.count() == backbone.backbone(pub, cells).cells.count()


def test_walks(spark):
    g, pub, cells = published(spark, BOB, 3)
    p = sample.published_weights(pub, cells)
    quota = {(r.sample_id, r.cell): r.quota for r in sample.quotas(cells, p, 8, "sample", 4).collect()}
    cell = {r.id: r.cell for r in cells.collect()}
    assert all(sum(q for (s, _), q in quota.items() if s == i) == 8 for i in range(4))
    for pick in (sample.sample_dfs, sample.sample_frontier):
        chosen = pick(pub, cells, 8, p, samples=4).cache()
        rows = chosen.collect()
        used = Counter((r.sample_id, cell[r.id]) for r in rows)
        size = Counter(r.sample_id for r in rows)
        # the root may be beyond its cell's quota by nothing: each cell has at least one
        assert all(n <= quota[k] for k, n in used.items()) and all(1 <= n <= 8 for n in size.values())
        e = sample.sample_edges(pub, chosen)
        for s in size:
            own = edges_graph(spark, [(r.src, r.dst) for r in e.filter(f"sample_id = {s}").collect()], [r.id for r in rows if r.sample_id == s])
            from orbitguard.operators.structure import connected_components

            assert connected_components(own).select("comp").distinct().count() == 1
    full = sample.sample_dfs(pub, cells, 8, p, samples=4, restart=True)
    assert all(r["count"] == 8 for r in full.groupBy("sample_id").count().collect())


def law(caps, p, n):
    """Probabilities of the sequential draw, by enumeration."""
    states = {(0,) * len(caps): 1.0}
    for _ in range(n):
        new = Counter()
        for s, q in states.items():
            open_ = [i for i in range(len(caps)) if s[i] < caps[i]]
            total = sum(p[i] for i in open_)
            for i in open_:
                new[tuple(x + (j == i) for j, x in enumerate(s))] += q * p[i] / total
        states = new
    return states


def test_race_follows_the_enumerated_law(spark):
    caps, p, n, runs = (1, 2, 3), (0.6, 0.3, 0.1), 3, 4000
    slots = spark.createDataFrame([(i, 1, caps[i], p[i]) for i in range(3)], "cell long, unit int, cap int, p double")
    for seed in ("a", "b"):
        taken = {}
        for r in sample.allocate(slots, n, seed, runs).collect():
            taken.setdefault(r.sample_id, [0, 0, 0])[r.cell] = r.taken
        seen = Counter(map(tuple, taken.values()))
        for s, q in law(caps, p, n).items():
            assert abs(seen[s] / runs - q) < 5 * (q * (1 - q) / runs) ** 0.5 + 1e-9
    assert sum(sample.allocate_sequential([(i, 1, caps[i], p[i]) for i in range(3)], 3, 1).values()) == 3


def test_space_size(spark):
    stats = spark.createDataFrame([(0, 1, 3), (1, 2, 2), (2, 3, 4)], "cell long, b_size int, mu int")
    for n in (6, 9, 12):
        free = sum(1 for k in product(range(1, 13), repeat=3) if k[0] + 2 * k[1] + 3 * k[2] == n)
        capped = sum(1 for k in product(range(1, 4), range(1, 3), range(1, 5)) if k[0] + 2 * k[1] + 3 * k[2] == n)
        assert sample.sample_space_size(stats, n) == free and sample.sample_space_size(stats, n, True) == capped
    drawn = Counter(tuple(sorted(sample.uniform_instances(stats, 9, s).items())) for s in range(300))
    assert len(drawn) == sample.sample_space_size(stats, 9, True) and min(drawn.values()) > 30
    assert sample.uniform_instances(stats, 100, 0) is None


def test_uniform_and_knowledge(spark):
    g, pub, cells = published(spark, FIVE, 3)
    s = sample.sample_uniform(pub, cells, 8)
    assert s is None or s.vertices.count() == 8
    p = sample.published_weights(pub, cells)
    found = sample.sample_with_knowledge(pub, cells, 8, p, lambda v, e: v == 8, tries=5)
    assert found is None or found.vertices.count() == 8


def test_utility(spark):
    g = edges_graph(spark, BOB, [50])
    d = {r.value: (r.n, round(r.cdf, 6)) for r in utility.degree_distribution(g.vertices, g.edges).collect()}
    assert d == {0: (1, round(1 / 9, 6)), 1: (2, round(3 / 9, 6)), 2: (3, round(6 / 9, 6)), 3: (2, round(8 / 9, 6)), 4: (1, 1.0)}
    own = utility.degree_distribution(g.vertices, g.edges)
    assert utility.ks(own.select("value", "n"), own, []).first()[0] == 0
    star = edges_graph(spark, [(0, i) for i in range(1, 9)])
    far = utility.ks(utility.degree_distribution(star.vertices, star.edges).select("value", "n"), own, []).first()[0]
    assert abs(far - (8 / 9 - 3 / 9)) < 1e-6
    c = {r.id: r.value for r in utility.clustering(g.vertices, g.edges).collect()}
    assert abs(c[2] - 1 / 6) < 1e-9 and abs(c[4] - 1 / 3) < 1e-9 and c[1] == 0.0
    r = {x.fraction: x.share for x in utility.resilience(star.vertices, star.edges, [0.0, 0.12]).collect()}
    assert r == {0.0: 1.0, 0.12: 1 / 9}
    assert utility.resilience_adaptive(star.vertices, star.edges, 1) == [1.0, 1 / 9]
    paths = utility.path_lengths(g.vertices, g.edges, 20).collect()
    assert len(paths) == 20 and len({(x.a, x.b) for x in paths}) == 20
    dist = {(1, 3): 2, (1, 7): 4, (6, 8): 2}
    found = {tuple(sorted((x.a, x.b))): x.value for x in paths}
    assert all(found[k] == v for k, v in dist.items() if k in found) and all(v == -1 for k, v in found.items() if 50 in k)


def test_degrees_of_exact_samples_without_making_them(spark):
    edges = [*FIVE, (50, 51), (60, 61), (61, 62), (70, 71), (71, 72)]  # with edges inside cells
    g, pub, cells = published(spark, edges, 3)
    p, n = sample.published_weights(pub, cells), len({v for e in edges for v in e})
    got = {(r.sample_id, r.value): r.n for r in sample.exact_degrees(pub, cells, n, p, samples=3).collect()}
    s = sample.sample_exact(pub, cells, n, p, samples=3)
    assert got == {(r.sample_id, r.value): r.n for r in utility.degree_distribution(*s.flat()).collect()}


def test_digits_of_a_space_from_its_logarithm(spark):
    """A sum over roots of unity tells the digits of numbers that are never made."""
    rng = random.Random(5)
    for _ in range(2):
        rows = [(c, rng.choice((1, 1, 2, 3)), rng.choice((2, 3, 7, 40))) for c in range(rng.randint(20, 90))]
        stats = spark.createDataFrame(rows, "cell long, b_size long, mu long")
        least, most = sum(r[1] for r in rows), sum(r[1] * r[2] for r in rows)
        for n in (least - 1, least, (3 * least + most) // 4, most, most + 1):
            for capped in (False, True):
                want = sample.digits(sample.sample_space_size(stats, n, capped))
                assert sample.space_digits(stats, n, capped, exact_steps=0) == sample.space_digits(stats, n, capped) == want
    stats = spark.range(400_000).select(F.col("id").alias("cell"), F.lit(1).cast("long").alias("b_size"), F.lit(5).cast("long").alias("mu"))
    # stars and bars
    free = (math.lgamma(1_500_000) - math.lgamma(400_000) - math.lgamma(1_100_001)) / math.log(10)
    assert sample.space_digits(stats, 1_500_000) == int(free) + 1 and sample.space_digits(stats, 1_999_999, True) == 6


def test_stats_of_a_released_backbone(spark):
    edges = [*FIVE, (50, 51), (60, 61), (61, 62), (70, 71), (71, 72)]
    g, pub, cells = published(spark, edges, 3)
    own = partition.refine(g)
    got = backbone.released_stats(backbone.backbone(g, own).stats, anonymize.ksym_instances(own, 3))
    rows = lambda s: sorted((r.b_size, r.v_size, r.mu) for r in s.collect())
    assert rows(got) == rows(backbone.backbone(pub, cells).stats)
