"""Samples drawn and measured in one task each, against the plain forms."""

import hashlib

import numpy as np
import pytest

from orbitguard import queries
from orbitguard.functions.digests import digests
from orbitguard.operators import local, sample
from orbitguard.operators.backbone import backbone
from orbitguard.operators.profile import Compact, measured, profiles
from orbitguard.plans import experiments
from orbitguard.plans.workload import workload
from orbitguard.sources.graph import Graph, edges_graph

T, D = "trade_network", "co_shipping_suppliers"


def plain_walk(around, cell, quota, root, n, order):
    """Depth first, a vertex at a time: those out of quota are marked as seen only."""
    left = dict(quota)
    left[cell[root]] -= 1
    seen, chosen = {root}, [root]
    stack = [iter(order(around.get(root, ())))]
    while stack and len(chosen) < n:
        u = next(stack[-1], None)
        if u is None:
            stack.pop()
        elif u not in seen:
            seen.add(u)
            if left.get(cell[u], 0) > 0:
                left[cell[u]] -= 1
                chosen.append(u)
                stack.append(iter(order(around.get(u, ()))))
    return chosen


@pytest.fixture(scope="module")
def w(spark, sf):
    return workload(spark, sf)


@pytest.mark.parametrize("name", [T, D])
def test_walks_equal_the_plain_walk(w, name):
    pub, cells = w.published(name, 5)
    p, n = experiments.published_weights(w, name, 5), w.size(name)
    around, cell = {}, {r.id: r.cell for r in cells.collect()}
    for r in pub.edges.collect():
        around.setdefault(r.src, []).append(r.dst)
        around.setdefault(r.dst, []).append(r.src)
    quota, roots = {}, {r.sample_id: r.root for r in sample.pick_root(pub, "sample", 3).collect()}
    for r in sample.quotas(cells, p, n, "sample", 3, race_slots=0).collect():
        quota.setdefault(r.sample_id, {})[r.cell] = r.quota
    got = {}
    for r in sample.sample_dfs(pub, cells, n, p, samples=3).collect():
        got.setdefault(r.sample_id, []).append(r.id)
    for s in range(3):
        by = lambda vs: sorted(vs, key=lambda v: hashlib.md5(f"sample:{s}:{v}".encode()).digest())  # noqa: B023, E731
        assert sorted(got[s]) == sorted(plain_walk(around, cell, quota[s], roots[s], n, by))
    packed = experiments.packed(w, name, 5)
    assert len(packed.near) < 2 * pub.edges.count()  # copies are one kind


def test_quotas_in_one_task(w):
    _, cells = w.published(T, 5)
    p, n = experiments.published_weights(w, T, 5), w.size(T)
    assert sorted(sample.quotas(cells, p, n, "sample", 3).collect()) == sorted(sample.quotas(cells, p, n, "sample", 3, race_slots=0).select("sample_id", "cell", "quota").collect())


@pytest.mark.parametrize("how", ["dfs", "exact", "frontier", "random"])
@pytest.mark.parametrize("name", [T, D])
def test_profiles_where_drawn(spark, w, name, how):
    pub, cells = w.published(name, 5)
    if how == "random":
        v = sample.sample_random_vertices(pub, w.size(name), samples=2)
    elif how == "exact":
        v, e = sample.sample_exact(pub, cells, w.size(name), experiments.published_weights(w, name, 5), samples=2).flat()
    else:
        v = {"dfs": sample.sample_dfs, "frontier": sample.sample_frontier}[how](pub, cells, w.size(name), experiments.published_weights(w, name, 5), samples=2)
    if how != "exact":
        v = v.cache()
        e = sample.sample_edges(pub, v)
    want = sorted(profiles(v, e, 50).collect())
    assert sorted(experiments.sampled_profiles(w, name, 5, 2, how, 50).collect()) == want
    if how != "exact":
        whole = {r.sample_id: r.n == 1 for r in profiles(v, e, 50, fractions=(0.0,), want=("resilience",)).collect()}
        assert {r.sample_id: r.one_piece for r in local.pieces(spark, experiments.packed(w, name, 5), v).collect()} == whole
    if name == D:
        assert sorted(experiments.sampled_profiles(w, name, 5, 2, how, 50, local_rows=1).collect()) == want


def test_walks_have_no_bound_on_arcs(spark):
    """1000 vertices, each joined with 2600 others: 5.2 million arcs, but two kinds."""
    g = spark.range(2600).selectExpr("id + 1000 as dst").crossJoin(spark.range(1000).selectExpr("id as src")).select("src", "dst")
    g = Graph.of(g)
    cells = g.vertices.selectExpr("id", "case when id < 1000 then 0L else 1000L end as cell")
    p = spark.createDataFrame([(0, 0.5), (1000, 0.5)], "cell long, p double")
    packed = local.pack(g, cells, p)
    assert len(packed.of) == 2 and len(packed.near) == 2 and len(packed.ids) == 3600
    rows = sample.sample_dfs(g, cells, 400, p, samples=2).groupBy("sample_id").count().collect()
    assert len(rows) == 2 and all(1 < r["count"] <= 400 for r in rows)


def test_digests_equal_hashlib():
    keys = np.concatenate([np.arange(5000), 10 ** np.arange(19), 10 ** np.arange(19) - 1, [(1 << 63) - 1]])
    plain = lambda every: [hashlib.md5(k.encode()).hexdigest()[:32] for k in every]
    got = lambda h: [f"{a:016x}{b:016x}" for a, b in h.tolist()]
    assert got(digests("sample:3:", keys)) == plain(f"sample:3:{v}" for v in keys)
    assert got(digests("x:", keys, keys[::-1])) == plain(f"x:{v}:{c}" for v, c in zip(keys, keys[::-1]))
    for head, some in (("x:", -keys[:50]), ("x" * 60, keys[:50])):  # no fit for one block, or a sign
        assert got(digests(head, some)) == plain(f"{head}{v}" for v in some)


@pytest.mark.parametrize("k, share", [(5, 0.0), (5, 0.1), (3, 0.02)])
def test_releases_in_arrays_equal_the_published_graph(spark, k, share):
    """A ring, a triangle and matched pairs (edges inside cells), a hub with twins, its mirror, and a path."""
    ring, pairs = [(i, (i + 1) % 6) for i in range(6)], [(10 + i, 20 + i) for i in range(4)]
    hubs = [(h, h + 1 + i) for h in (100, 200) for i in range(7)] + [(100, 300), (200, 300), (300, 301), (301, 302)]
    g = edges_graph(spark, ring + pairs + hubs + [(400, 401), (401, 402), (400, 402), (10, 300)] + [(302, i) for i in range(6)])
    w = workload(spark, "")
    w.once(("graph", "toy"), lambda: g.stored())
    pub, cells = experiments.released(w, "toy", k, share)
    p = experiments.published_weights(w, "toy", k, share)
    want, of = local.pack(pub, cells, p), experiments.releases(w, "toy", [(1, 0.0), (k, share)], bone=True)
    got = of.graph(1)
    arcs = lambda x: sorted(zip(*(e.tolist() for e in x.induced(np.arange(len(x.ids))))))
    both = lambda x: sorted((min(e), max(e)) for e in arcs(x))
    assert got.ids.tolist() == want.ids.tolist() and both(got) == both(want) == sorted((r.src, r.dst) for r in pub.edges.collect())
    assert got.names[got.cell].tolist() == want.names[want.cell].tolist() and np.allclose(got.p, want.p, rtol=1e-12)
    assert len(got.of) == len(want.of)
    b, own = backbone(pub, cells), of.backbone(1)
    assert own.ids.tolist() == sorted(r.id for r in b.cells.collect())
    ends = zip(own.ids[own.a].tolist(), own.ids[own.b].tolist())
    assert sorted((min(e), max(e)) for e in ends) == sorted((r.src, r.dst) for r in b.graph.edges.collect())
    slots = sorted((r.cell, r.unit, r.cap) for r in sample.exact_slots(b, p).collect())
    assert sorted(zip(own.names.tolist(), own.unit.tolist(), own.cap.tolist())) == slots
    n, order = len(want.ids) // 2, {v: i for i, v in enumerate(want.ids.tolist())}
    around = [[] for _ in want.ids]
    for a, c in both(want):
        around[order[a]].append(order[c])
        around[order[c]].append(order[a])
    for s in range(20):
        rank, quota = want.ranks("sample", s, "hash"), dict(enumerate(want.quota(n, "sample", s).tolist()))
        plain = plain_walk(dict(enumerate(around)), want.cell.tolist(), quota, want.root("sample", s), n, lambda vs: sorted(vs, key=rank.__getitem__))  # noqa: B023
        assert got.walk(n, "sample", s).tolist() == plain


def test_all_hub_shares_run_together_without_publishing(w, monkeypatch):
    monkeypatch.setattr(experiments, "released", lambda *a: pytest.fail("a release was made"))
    rows = experiments.hub_utility_curve(w, T, (5, 10), (0.0, 0.05), samples=2, pairs=20).collect()
    assert sorted((r.k, r.share, r.samples) for r in rows) == [(k, s, 2) for k in (5, 10) for s in (0.0, 0.05)]


def test_long_neighbourhoods_are_taken_many_at_a_time(monkeypatch):
    """Two hubs that share leaves, and a chain behind every tenth: the walk is the plain one for any look-ahead."""
    hubs, leaves = 2, 400
    edges = [(h, hubs + i) for h in range(hubs) for i in range(leaves)] + [(hubs + i, hubs + leaves + i // 10) for i in range(0, leaves, 10)]
    n = hubs + leaves + leaves // 10
    cell = np.array([0] * hubs + [1 if i % 10 == 0 else 2 for i in range(leaves)] + [3] * (leaves // 10))
    a, b = np.array(edges + [e[::-1] for e in edges]).T
    start = np.concatenate(([0], np.cumsum(np.bincount(a, minlength=n))))
    near, every = b[np.argsort(a, kind="stable")], np.arange(n)
    g = local.Packed(every, cell, every, np.arange(4), np.array([0.1, 0.5, 0.2, 0.2]), cell, start, near, np.arange(n + 1), every)
    around = {v: near[start[v] : start[v + 1]].tolist() for v in range(n)}
    for ahead, few in ((64, 64), (1, 0), (3, 3)):
        monkeypatch.setattr(local, "AHEAD", ahead)
        monkeypatch.setattr(local, "FEW", few)
        for s in range(10):
            rank, quota = g.ranks("x", s, "hash"), dict(enumerate(g.quota(n - 60, "x", s).tolist()))
            plain = plain_walk(around, cell.tolist(), quota, g.root("x", s), n - 60, lambda vs: sorted(vs, key=rank.__getitem__))  # noqa: B023
            assert g.walk(n - 60, "x", s).tolist() == plain


def test_kinds_are_measured_as_their_members():
    """Graphs of kinds against the same graphs with every vertex a kind of its own."""
    rng, every = np.random.default_rng(7), ("degree", "path", "clustering", "resilience")
    for _ in range(100):
        kind = np.repeat(np.arange(8), rng.integers(1, 5, 8))
        rng.shuffle(kind)
        ids = np.sort(rng.choice(1000, len(kind), replace=False))
        low, high = np.triu_indices(8, 1)
        met = rng.random(len(low)) < rng.random()
        a, b = low[met], high[met]
        plain = [(i, j) for x, y in zip(a, b) for i in ids[kind == x] for j in ids[kind == y]]
        src, dst = np.array(plain, np.int64).reshape(-1, 2).T
        got = [measured(g, 40, "x", [0.0, 0.1, 0.4], every).values.tolist() for g in (Compact.of_kinds(ids, kind, a, b), Compact(ids, src, dst))]
        assert got[0] == got[1]


@pytest.mark.parametrize("how", ["dfs", "exact", "frontier", "random"])
def test_copies_do_not_count_against_the_bound(spark, monkeypatch, how):
    """Three hubs that share 200 leaves: a sample has 203 vertices and as many edges or more, but one between kinds, so no sample is made as a table."""
    g = edges_graph(spark, [(h, 10 + i) for h in range(3) for i in range(200)])
    w = workload(spark, "")
    w.once(("graph", "toy"), lambda: g.stored())
    v, e = experiments.drawn(w, "toy", 5, 2, how)
    want = sorted(profiles(v, e, 50).collect())
    monkeypatch.setattr(experiments, "drawn", lambda *a, **k: pytest.fail("samples were made"))
    assert e.groupBy("sample_id").count().filter("count > 150").count() == 2
    assert sorted(experiments.sampled_profiles(w, "toy", 5, 2, how, 50, local_rows=220).collect()) == want


def test_degrees_of_exact_samples_from_the_original_graph(spark, sf):
    """The degrees of the published graph's samples, which is not made; slots meet in many pieces."""
    for name, k in (("trade_network", 5), ("co_ordered_parts", 10)):
        w = workload(spark, sf)
        of = experiments.releases(w, name, [(k, 0.0)], bone=True)
        got = {tuple(r) for r in local.exact_degrees(spark, of, w.size(name), "sample", 3).drop("plan").collect()}
        experiments.degree_ks_of_exact(w, name, k, 2)
        assert ("published", name, k) not in w._kept
        want = sample.exact_degrees(*w.published(name, k), w.size(name), experiments.published_weights(w, name, k), samples=3)
        assert got == {(r.sample_id, r.value, r.n) for r in want.collect()}


def test_a_race_in_pieces_takes_the_same_slots():
    rng = np.random.default_rng(4)
    names, cap, unit, p = np.arange(300) * 7, rng.integers(-1, 40, 300), rng.integers(1, 4, 300), rng.random(300) + 0.01
    for n in (1, 50, 1000, 10**6):
        whole = local.race(names, unit, cap, p, n, "x", 3)
        assert all(np.array_equal(whole, local.race(names, unit, cap, p, n, "x", 3, together=t)) for t in (1, 30, 500))


def test_walks_are_checked_without_the_published_graph(spark, sf, monkeypatch):
    """The cells and weights of the published graph are those that it has once it is made; the report makes neither it nor its arrays."""
    w = workload(spark, sf)
    for name in (T, "co_ordered_parts"):
        cells, p = experiments.published_cells(w, name, 5)
        assert sorted(cells.collect()) == sorted(w.published(name, 5)[1].select(cells.columns).collect())
        want = {r.cell: r.p for r in experiments.published_weights(w, name, 5).collect()}
        assert {r.cell: pytest.approx(r.p, rel=1e-12) for r in p.collect()} == want
    w = workload(spark, sf)
    monkeypatch.setattr(w, "published", lambda *a: pytest.fail("a graph was published"))
    monkeypatch.setattr(experiments, "packed", lambda *a: pytest.fail("a published graph is in the driver's arrays"))
    assert queries._walk_report(w, D, 2, experiments.walked(w, D, 5, 2)).select("over_quota", "over_size", "in_pieces", "samples").first() == (0, 0, 0, 2)
    w.forget(D)
    assert not [k for k in w._kept if D in k]
