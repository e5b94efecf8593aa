"""The backbone: what remains when copies of components inside cells are taken away; reductions and the quotient."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.functions.hashing import multiset_hash
from orbitguard.operators.matching import represented
from orbitguard.operators.structure import contracted_components, induced
from orbitguard.plans.iterate import checkpointed
from orbitguard.sources.graph import Graph


def _with_cells(g: Graph, cells: DataFrame) -> DataFrame:
    """Arcs with the cells of both ends."""
    a = g.arcs.join(cells.select(F.col("id").alias("src"), F.col("cell").alias("sc")), "src")
    return a.join(cells.select(F.col("id").alias("dst"), F.col("cell").alias("dc")), "dst")


def outside_signature(g: Graph, cells: DataFrame, exact: bool = False, met: DataFrame | None = None) -> DataFrame:
    """id, cell and a signature of the neighbours outside the own cell: two hashes (a, b), or exactly their sorted list (sig)."""
    out = (_with_cells(g, cells) if met is None else met).filter("sc <> dc")
    if exact:
        s = out.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("sig"))
        return cells.join(s, cells["id"] == s["src"], "left").select("id", "cell", F.coalesce("sig", F.array().cast("array<long>")).alias("sig"))
    s = out.groupBy("src").agg(multiset_hash("dst", salt=11).alias("a"), multiset_hash("dst", salt=12).alias("b"))
    zero = F.lit(0).cast("long")
    return cells.join(s, cells["id"] == s["src"], "left").select("id", "cell", F.coalesce("a", zero).alias("a"), F.coalesce("b", zero).alias("b"))


def cell_components(g: Graph, cells: DataFrame, met: DataFrame | None = None) -> DataFrame:
    """id, cell, comp: components of the subgraph inside each cell, under their least id. Only edges inside cells are iterated over."""
    inside = (_with_cells(g, cells) if met is None else met).filter("sc = dc and src < dst").select("src", "dst")
    comp = contracted_components(inside)
    return cells.join(comp, "id", "left").select("id", "cell", F.coalesce("comp", "id").alias("comp"))


def _is_copy(own, other) -> bool | None:
    """Whether two components are isomorphic by a map that keeps the outside neighbours."""
    from orbitguard.operators.exact import isomorphism

    names: dict = {}
    adj = [{int(r["id"]): [int(w) for w in r["around"]] for r in p} for p in (own, other)]
    colour = [{int(r["id"]): names.setdefault((r["a"], r["b"]), len(names)) for r in p} for p in (own, other)]
    return True if isomorphism(*adj, *colour) is not None else None


def copy_classes(g: Graph, cells: DataFrame, exact: bool = True, comp: DataFrame | None = None) -> DataFrame:
    """cell, comp, size, comp_class: components of a cell that are copies of each other, named by the least.

    Copies are isomorphic by a map that keeps the outside neighbours of each vertex. Single vertices need only equal
    signatures. Larger components are grouped by size, signatures and one round of refinement; within
    a group each is compared with the least in Python, or with exact=False the isomorphism is taken for granted.
    """
    met = checkpointed(_with_cells(g, cells))
    comp = cell_components(g, cells, met) if comp is None else comp
    at = checkpointed(comp.join(outside_signature(g, cells, met=met).drop("cell"), "id"))
    inside = met.filter("sc = dc").select("src", "dst")
    near = inside.join(at.select(F.col("id").alias("dst"), F.xxhash64("a", "b").alias("h")), "dst").groupBy("src", "h").agg(F.count("*").alias("k"))
    near = near.groupBy(F.col("src").alias("id")).agg(multiset_hash("h", "k").alias("near"))
    each = at.join(near, "id", "left").select("cell", "comp", F.xxhash64("a", "b", "near").alias("h")).groupBy("cell", "comp", "h").agg(F.count("*").alias("k"))
    kind = each.groupBy("cell", "comp").agg(F.sum("k").alias("size"), multiset_hash("h", "k", salt=21).alias("x"), multiset_hash("h", "k", salt=22).alias("y"))
    kind = checkpointed(kind)
    least = kind.groupBy("cell", "size", "x", "y").agg(F.min("comp").alias("comp_class"))
    by_hash = kind.join(least, ["cell", "size", "x", "y"])
    if not exact:
        return by_hash.select("cell", "comp", "size", "comp_class")
    simple = by_hash.filter("size = 1").select("cell", "comp", "size", "comp_class")
    rest = kind.filter("size > 1")
    around = inside.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list("dst")).alias("around"))
    rows = at.join(rest.select("comp", "size", "x", "y"), "comp").join(around, "id")
    rows = rows.groupBy(F.col("comp").alias("name"), "cell", "size", "x", "y").agg(F.array_sort(F.collect_list(F.struct("id", "a", "b", "around"))).alias("payload"))
    found = represented(rows, ["cell", "size", "x", "y"], F.size("payload"), _is_copy, "boolean")
    found = rest.join(found.select(F.col("name").alias("comp"), F.col("rep").alias("comp_class")), "comp")
    return simple.unionByName(found.select("cell", "comp", "size", "comp_class"))


@dataclass
class Backbone:
    """The graph, its cells, stats(cell, b_size, v_size, mu) and, for all components, their classes."""

    graph: Graph
    cells: DataFrame
    stats: DataFrame
    classes: DataFrame


def backbone(g: Graph, cells: DataFrame, exact: bool = True) -> Backbone:
    """All cells at once: of each class of copies the component of least id stays."""
    comp = checkpointed(cell_components(g, cells))
    classes = checkpointed(copy_classes(g, cells, exact, comp))
    kept = checkpointed(comp.join(classes.filter("comp = comp_class").select("comp"), "comp", "left_semi").select("id", "cell"))
    stats = cells.groupBy("cell").agg(F.count("*").alias("v_size")).join(kept.groupBy("cell").agg(F.count("*").alias("b_size")), "cell")
    stats = checkpointed(stats.select("cell", "b_size", "v_size", F.expr("v_size div b_size").alias("mu")))
    return Backbone(induced(g, kept), kept, stats, classes)


def released_stats(stats: DataFrame, instances: DataFrame) -> DataFrame:
    """The stats of the backbone that a graph has once its cells are copied, each into so many instances(cell, m): the backbone stays."""
    met = stats.join(instances, "cell").select("cell", "b_size", (F.col("v_size") * F.col("m")).alias("v_size"))
    return checkpointed(met.select("cell", "b_size", "v_size", F.expr("v_size div b_size").alias("mu")))


def uneven_cells(b: Backbone) -> DataFrame:
    """Cells that are no whole multiple of their backbone cell: the partition is then no sub-automorphism partition."""
    return b.stats.filter("v_size % b_size <> 0")


def certified_orbits(g: Graph, cells: DataFrame) -> DataFrame:
    """Cells of one class of single vertices: they are orbits, whatever made them."""
    return copy_classes(g, cells).groupBy("cell").agg(F.max("size").alias("most"), F.count_distinct("comp_class").alias("classes")).filter("most = 1 and classes = 1").select("cell")


# ---------------------------------------------------------------- reductions

def reduce_cell(g: Graph, cells: DataFrame, cell: int, instances: int) -> tuple[Graph, DataFrame]:
    """Takes copies out of one cell until each class has at most so many components (the least stay)."""
    from pyspark.sql import Window

    classes = copy_classes(g, cells).filter(F.col("cell") == cell)
    rank = F.row_number().over(Window.partitionBy("comp_class").orderBy("comp"))
    gone = classes.withColumn("r", rank).filter(F.col("r") > instances).select("comp")
    kept = checkpointed(cell_components(g, cells).join(gone, "comp", "left_anti").select("id", "cell"))
    return induced(g, kept), kept


def reduction_le(a: DataFrame, b: DataFrame) -> bool:
    """Whether the reduction a(cell, instances) is below b in every cell."""
    met = a.select("cell", F.col("instances").alias("x")).join(b.select("cell", F.col("instances").alias("y")), "cell", "full_outer")
    return met.filter("x is null or y is null or x > y").isEmpty()


def _lattice(a: DataFrame, b: DataFrame, pick) -> DataFrame:
    met = a.select("cell", F.col("instances").alias("x")).join(b.select("cell", F.col("instances").alias("y")), "cell")
    return met.select("cell", pick("x", "y").alias("instances"))


def lattice_meet(a: DataFrame, b: DataFrame) -> DataFrame:
    return _lattice(a, b, F.least)


def lattice_join(a: DataFrame, b: DataFrame) -> DataFrame:
    return _lattice(a, b, F.greatest)


def backbone_difference(anon, g: Graph, cells: DataFrame, exact: bool = True) -> DataFrame:
    """Vertices that only one of the backbones of a graph and of its copied form has (empty: the backbone is preserved)."""
    own = backbone(g, cells, exact).cells.select("id")
    other = backbone(*anon.flat(), exact).cells.select(F.col("id").alias("flat"))
    names = anon.vertices.join(anon.bases(), "id").select((F.col("base") + F.col("copy")).alias("flat"), "id", "copy")
    other = checkpointed(names.join(other, "flat", "left_semi"))
    only = other.join(own, "id", "left_anti").unionByName(other.filter("copy > 0")).select("id", F.lit("copied").alias("side"))
    return only.unionByName(own.join(other, "id", "left_anti").select("id", F.lit("original").alias("side")))


# ---------------------------------------------------------------- quotient

def quotient(g: Graph, cells: DataFrame, loops: bool = False, weights: bool = False) -> DataFrame:
    """cell_a, cell_b (and n, the edges between them): the graph with each cell merged into one vertex."""
    e = _with_cells(g, cells).filter("src < dst").select(F.least("sc", "dc").alias("cell_a"), F.greatest("sc", "dc").alias("cell_b"))
    e = e if loops else e.filter("cell_a <> cell_b")
    return e.groupBy("cell_a", "cell_b").agg(F.count("*").alias("n")) if weights else e.distinct()


def skeleton_report(g: Graph, cells: DataFrame) -> DataFrame:
    """Vertices and edges of the graph, its backbone and its quotient, one row each."""
    b = backbone(g, cells)
    q = quotient(g, cells)
    rows = None
    for name, v, e in (("graph", g.vertices, g.edges), ("backbone", b.cells, b.graph.edges), ("quotient", cells.select("cell").distinct(), q)):
        one = v.agg(F.count("*").alias("vertices")).crossJoin(e.agg(F.count("*").alias("edges"))).select(F.lit(name).alias("skeleton"), "vertices", "edges")
        rows = one if rows is None else rows.unionByName(one)
    return rows
