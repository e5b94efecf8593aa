from test_partition import BOB

from orbitguard.operators import partition, reident
from orbitguard.plans import baselines
from orbitguard.sources.graph import edges_graph


def ids(df):
    return {r.id for r in df.collect()}


def test_knowledge_example(spark):
    g = edges_graph(spark, BOB)
    k = reident.knowledge_features(g)
    assert ids(reident.candidate_set(k, reident.knows_min_degree(3))) == {2, 4, 5}
    assert ids(reident.candidate_set(k, reident.knows_nbr_degree(2, 1))) == {2}
    p = {r.id: r.probability for r in reident.reid_probability(reident.degree(g)).collect()}
    assert p[2] == 1.0 and p[4] == 0.5


def test_measures(spark):
    g = edges_graph(spark, BOB, [40])
    assert {r.id: r.f for r in reident.triangles(g).collect()} == {1: 0, 2: 1, 3: 0, 4: 1, 5: 1, 6: 0, 7: 0, 8: 0, 40: 0}
    s = {r.id: r.f for r in reident.degree_sequence(g).collect()}
    assert s[2] == [1, 1, 3, 3] and s[40] == []
    assert {r.id: r.f for r in reident.degree_sequence(g, desc=True).collect()}[2] == [3, 3, 1, 1]
    a, b = (reident.measure_partition(reident.degree_sequence(g, as_hash=h)) for h in (True, False))
    assert partition.same_partition(a, b)


def test_orbit_bound_and_power(spark):
    g = edges_graph(spark, BOB)
    cells = partition.orbits(g, "exact").cells
    values = []
    for f in (reident.degree(g), reident.combine(reident.degree_sequence(g), reident.triangles(g))):
        assert reident.orbit_bound_violations(cells, f).isEmpty()
        r = reident.reid_power(f, cells).first()
        assert r.r <= 1 and r.s <= 1
        values.append((r.r, r.s))
    assert values[0] <= values[1]
    k5 = edges_graph(spark, [(a, b) for a in range(5) for b in range(a)])
    whole = reident.reid_power(reident.degree(k5), partition.refine(k5)).first()
    assert whole.r is None and whole.s == 1.0
    none = edges_graph(spark, [])
    assert reident.reid_power(reident.degree(none), partition.refine(none)).first().r is None


def test_neighbourhoods_and_baselines(spark):
    g = edges_graph(spark, BOB)
    exact = {r.id: r.f for r in reident.ego_signature(g, exact=True).collect()}
    assert exact[1] == exact[3] and exact[4] == exact[5] and exact[6] == exact[7] == exact[8] and exact[2] != exact[4]
    assert baselines.k_degree_level(g) == 1 and baselines.k_neighborhood_level(g) == 1
    ring = edges_graph(spark, [(i, (i + 1) % 6) for i in range(6)])
    assert baselines.k_degree_level(ring) == baselines.k_neighborhood_level(ring) == 6
    wanted = [r.wanted for r in baselines.k_degree_sequence(g, 3).collect()]
    assert min(wanted.count(w) for w in set(wanted)) >= 3
    levels = {r.measure: r.level for r in baselines.naive_levels(g).collect()}
    assert levels["combined"] <= levels["degree"]


def test_neighbourhoods_make_no_wedges_at_hubs(spark, monkeypatch):
    """A hub of 3000 leaves has 9 million wedges and no triangle; rims come from triangles alone."""
    star = [(h, 10 + 3000 * h + i) for h in (0, 1) for i in range(3000)]
    g = edges_graph(spark, [*star, (2, 3), (2, 4), (3, 4)])
    kept = []
    monkeypatch.setattr(reident, "checkpointed", lambda df: kept.append(df.columns) or df)
    f = {r.id: r.f for r in reident.ego_signature(g, exact=True).collect()}
    assert ["a", "b", "c"] in kept and [sorted(r) for r in reident.triangle_rows(g).collect()] == [[2, 3, 4]]
    assert f[0] == f[1] == 0 and f[2] == f[3] == f[4] == 2 and len(f) == 6005
