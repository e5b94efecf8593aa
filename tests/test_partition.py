import random

import pytest
from brute import orbits as brute_orbits
from brute import refined

from orbitguard.operators import partition
from orbitguard.operators.exact import exact_orbits
from orbitguard.operators.structure import bfs, connected_components, largest_component
from orbitguard.sources.graph import edges_graph

BOB = [(1, 2), (2, 3), (2, 4), (2, 5), (4, 5), (4, 6), (5, 8), (6, 7), (7, 8)]
FIVE = [(1, 3), (2, 3), (3, 4), (3, 5), (4, 6), (5, 7), (6, 8), (7, 8)]
TRIANGLES_HEXAGON = [(1, 2), (2, 3), (1, 3), (4, 5), (5, 6), (4, 6), (7, 8), (8, 9), (9, 10), (10, 11), (11, 12), (7, 12)]


def as_dict(df):
    return {r.id: r.cell for r in df.collect()}


@pytest.mark.parametrize("edges", [BOB, FIVE, [(1, 2), (2, 3), (3, 4), (1, 4)], [(1, 2)], [(1, 2), (1, 3), (1, 4), (2, 3), (2, 4), (3, 4)]])
def test_refine_and_orbits(spark, edges):
    g = edges_graph(spark, edges)
    vs = {v for e in edges for v in e}
    assert as_dict(partition.refine(g)) == refined(edges, vs)
    assert as_dict(partition.refine(g, exact=True)) == refined(edges, vs)
    found, complete = exact_orbits(g)
    assert complete and as_dict(found) == brute_orbits(edges, vs)


def test_random_orbits(spark):
    rng = random.Random(3)
    for _ in range(4):
        n = rng.randint(5, 7)
        edges = [(a, b) for a in range(n) for b in range(a) if rng.random() < 0.4]
        if edges:
            g = edges_graph(spark, edges, list(range(n)))
            assert as_dict(exact_orbits(g)[0]) == brute_orbits(edges, range(n))


def test_colouring_can_be_coarser_than_orbits(spark):
    g = edges_graph(spark, TRIANGLES_HEXAGON)
    assert set(as_dict(partition.refine(g)).values()) == {1}
    found, complete = exact_orbits(g)
    assert complete and as_dict(found) == {v: 1 if v <= 6 else 7 for v in range(1, 13)}
    assert not partition.same_partition(partition.refine(g), found)
    assert partition.is_finer(found, partition.refine(g))


def test_component_limit_is_reported(spark):
    found, complete = exact_orbits(edges_graph(spark, TRIANGLES_HEXAGON), max_component=4)
    assert not complete


def test_empty_single_isolated(spark):
    g = edges_graph(spark, [], [7, 9])
    assert as_dict(partition.refine(g)) == {7: 7, 9: 7}
    assert partition.is_forest(g)
    empty = edges_graph(spark, [])
    assert partition.refine(empty).count() == 0 and connected_components(empty).count() == 0


def test_forest(spark):
    g = edges_graph(spark, [(1, 2), (2, 3), (4, 5)], [6])
    assert partition.is_forest(g) and partition.orbits(g).kind == "orbit"
    assert not partition.is_forest(edges_graph(spark, BOB))
    with pytest.raises(ValueError):
        partition.forest_orbits(edges_graph(spark, BOB))
    assert {r.id for r in partition.orbit_of(partition.refine(g), 1).collect()} == {1, 3}


def test_sub_automorphism(spark):
    g = edges_graph(spark, [(1, 2), (2, 3), (3, 4), (1, 4)])
    p = lambda *cells: spark.createDataFrame([(v, min(c)) for c in cells for v in c], "id long, cell long")
    assert partition.is_sub_automorphism(g, p([1, 2], [3, 4]))
    assert not partition.is_sub_automorphism(g, p([1, 2, 3], [4]))


def test_automorphism(spark):
    g = edges_graph(spark, BOB)
    swap = {1: 3, 3: 1}
    yes = spark.createDataFrame([(v, swap.get(v, v)) for v in range(1, 9)], "id long, image long")
    no = spark.createDataFrame([(v, {1: 2, 2: 1}.get(v, v)) for v in range(1, 9)], "id long, image long")
    assert partition.is_automorphism(g, yes) and not partition.is_automorphism(g, no)


def test_equitable_and_stats(spark):
    g = edges_graph(spark, FIVE)
    cells = partition.refine(g)
    assert partition.is_equitable(g, cells).isEmpty()
    assert not partition.is_equitable(g, partition.refine_rounds(g, 1)).isEmpty()
    s = {r.cell: (r.size, r.degree) for r in partition.cell_stats(g, cells).collect()}
    assert s == {1: (2, 1), 3: (1, 4), 4: (2, 2), 6: (2, 2), 8: (1, 2)}


def test_components_and_bfs(spark):
    g = edges_graph(spark, [(i, i + 1) for i in range(30)] + [(100, 101)], [500])
    c = {r.id: r.comp for r in connected_components(g).collect()}
    assert c[30] == 0 and c[101] == 100 and c[500] == 500
    assert largest_component(g).vertices.count() == 31
    d = {r.id: r.depth for r in bfs(g.arcs, g.vertices.filter("id = 0")).collect()}
    assert d == {i: i for i in range(31)}


def test_twins_are_proved_in_components_of_any_size(spark):
    """A component beyond the bound whose cells are twins needs no search; one with another cell still does."""
    g = edges_graph(spark, [(0, 10), (0, 11), (0, 12), (0, 1), (0, 2), (1, 2), (1, 20), (1, 21), (2, 20), (2, 21), (1, 30), (1, 31), (1, 32), (1, 33)])
    cells, complete = exact_orbits(g, max_component=3)
    assert complete and partition.same_partition(cells, partition.refine(g))
    square = edges_graph(spark, [(0, 1), (1, 2), (2, 3), (3, 0), (0, 10), (1, 11), (2, 12), (3, 13)])
    assert not exact_orbits(square, max_component=3)[1] and exact_orbits(square)[1]


def test_orbits_of_components_of_any_size(spark):
    """A hub of 4100 pentagons and of as many paths: 36 901 vertices in one piece, which the hub alone holds together."""
    edges = []
    for i in range(1, 4101):
        edges += [(10 * i + j, 10 * i + (j + 1) % 5) for j in range(5)] + [(0, 10 * i + j) for j in range(5)]
        edges += [(10 * i + 5 + j, 10 * i + 6 + j) for j in range(3)] + [(0, 10 * i + 5 + j) for j in range(4)]
    g = edges_graph(spark, edges)
    cells, complete = exact_orbits(g)
    assert complete and {r.cell: r["count"] for r in cells.groupBy("cell").count().collect()} == {0: 1, 10: 20500, 15: 8200, 16: 8200}
    # two triangles and a hexagon below a hub are of one colour, but not one orbit
    small = edges_graph(spark, [*TRIANGLES_HEXAGON, *((99, v) for v in sorted({v for e in TRIANGLES_HEXAGON for v in e}))])
    cells, complete = exact_orbits(small)
    assert complete and as_dict(cells) == {**as_dict(exact_orbits(edges_graph(spark, TRIANGLES_HEXAGON))[0]), 99: 99}

