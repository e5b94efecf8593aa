import pytest
from brute import automorphisms, copied
from test_partition import BOB, FIVE
from pyspark.sql import functions as F

from orbitguard.operators import anonymize, backbone, partition
from orbitguard.plans.iterate import shared_folder
from orbitguard.sources.graph import edges_graph
from orbitguard.sources.io import read_published


def edge_set(anon):
    return {frozenset(((r.src, r.src_copy), (r.dst, r.dst_copy))) for r in anon.edges.collect()}


@pytest.mark.parametrize("k, size", [(2, (10, 14)), (3, (18, 44)), (5, (28, 108)), (7, (38, 200))])
def test_copying_is_the_sequential_one(spark, k, size):
    g = edges_graph(spark, FIVE)
    cells = partition.refine(g)
    anon = anonymize.k_symmetrize(g, cells, k)
    around = copied(FIVE, {r.id: r.cell for r in cells.collect()}, k)
    assert edge_set(anon) == {frozenset((v, w)) for v, ws in around.items() for w in ws}
    assert (anon.vertices.count(), anon.edges.count()) == size
    cost = anonymize.predict_cost(g, cells, anonymize.ksym_instances(cells, k)).first()
    assert (cost.new_vertices, cost.new_edges) == (size[0] - 8, size[1] - 8)
    assert anonymize.certify_copies(anon).isEmpty() and anonymize.missing_originals(anon, g).isEmpty()
    flat, named = anon.flat()
    assert anonymize.is_k_symmetric(named, k) and partition.is_equitable(flat, named).isEmpty()
    assert backbone.backbone_difference(anon, g, cells).isEmpty()
    assert size[0] - 8 <= (k - 1) * 8 and size[1] - 8 < k * (k - 1) * 64


def test_copy_on_a_path_gives_one_orbit(spark):
    g = edges_graph(spark, [(2, 1), (1, 3)])
    cells = partition.refine(g)
    anon = anonymize.copy_cell(g, cells, 1)
    flat, named = anon.flat()
    edges = [(r.src, r.dst) for r in flat.edges.collect()]
    vs = {v for e in edges for v in e}
    assert len(edges) == 4 and len({f[min(vs)] for f in automorphisms(edges, vs)}) == 4
    assert named.select("cell").distinct().count() == 2


def test_minimal_never_adds_more(spark):
    g = edges_graph(spark, FIVE)
    cells = partition.refine(g)
    anon, plan = anonymize.k_symmetrize_minimal(g, cells, 3)
    assert anon.vertices.count() == 17
    for k in (2, 4):
        assert anonymize.k_symmetrize_minimal(g, cells, k)[0].vertices.count() <= anonymize.k_symmetrize(g, cells, k).vertices.count()
    twins = edges_graph(spark, [(0, i) for i in range(1, 6)] + [(0, 9), (9, 10)])
    small, plan = anonymize.k_symmetrize_minimal(twins, partition.refine(twins), 3)
    assert {r.cell: r.m for r in plan.collect()}[1] == 5  # not fewer than the graph has


def test_requirements(spark):
    g = edges_graph(spark, BOB)
    cells = partition.refine(g)
    stats = partition.cell_stats(g, cells)
    same = anonymize.f_symmetrize(g, cells, anonymize.need_k(stats, 3))
    assert edge_set(same) == edge_set(anonymize.k_symmetrize(g, cells, 3))
    need = anonymize.exclude_hubs(stats, 3, 3)
    freed = anonymize.f_symmetrize(g, cells, need)
    assert anonymize.unmet(freed.flat()[1].withColumn("cell", (F.col("cell") / (1 << 20)).cast("long")), need).isEmpty()
    assert freed.edges.count() <= same.edges.count()
    assert anonymize.hub_threshold(stats, 0.0) == 4 and anonymize.hub_threshold(stats, 0.125) == 3
    costs = []
    for share in (0.0, 0.125, 0.5):
        m = anonymize.instances_of(stats, anonymize.exclude_top_fraction(stats, 3, share))
        costs.append(int(anonymize.predict_cost(g, cells, m).first().total))
    assert costs == sorted(costs, reverse=True)
    assert anonymize.falls_with_degree(stats, anonymize.need_inverse_degree(stats, 10))
    assert anonymize.falls_with_degree(stats, anonymize.need_steps(stats, [(1, 10), (3, 5)]))
    assert not anonymize.falls_with_degree(stats, anonymize.need_column(stats, F.col("degree")))


def test_publish_round_trip(spark):
    g = edges_graph(spark, FIVE)
    path = shared_folder(spark, "published")
    anonymize.publish(anonymize.k_symmetrize(g, partition.refine(g), 3), path, 8)
    pub, cells, n = read_published(spark, path)
    assert n == 8 and pub.edges.count() == 44 and sorted(r.id for r in cells.collect()) == list(range(18))
    assert anonymize.symmetry_level(cells) == 3


def test_naive(spark):
    g = edges_graph(spark, BOB)
    other, mapping = anonymize.naive_anonymize(g)
    m = {r.id: r.pub_id for r in mapping.collect()}
    assert sorted(m.values()) == list(range(8))
    assert {frozenset((m[a], m[b])) for a, b in BOB} == {frozenset((r.src, r.dst)) for r in other.edges.collect()}
