"""Partitions of the vertices: stable colouring, its rounds, and checks. A partition is (id, cell); a cell's name is its least id."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from orbitguard.functions.hashing import multiset_hash
from orbitguard.operators.structure import connected_components
from orbitguard.plans.iterate import checkpointed


def named(colours: DataFrame, *colour: str) -> DataFrame:
    """id, cell: each class of equal colours under its least id."""
    least = colours.groupBy(*colour).agg(F.min("id").alias("cell"))
    on = [colours[c].eqNullSafe(least[c]) for c in colour]
    cond = on[0]
    for x in on[1:]:
        cond = cond & x
    return colours.join(least, cond).select("id", "cell")


def _round(g, colours: DataFrame) -> DataFrame:
    """The next colours: own colour and how many neighbours have which. Counted before they are hashed, so a hub costs one row a colour."""
    seen = g.arcs.join(colours.withColumnsRenamed({"id": "dst"}), "dst").groupBy("src", "a", "b").agg(F.count("*").alias("n"))
    around = seen.groupBy("src").agg(multiset_hash("a", "b", "n", salt=1).alias("x"), multiset_hash("a", "b", "n", salt=2).alias("y"))
    out = colours.join(around, colours["id"] == around["src"], "left")
    return out.select("id", F.xxhash64(F.lit(3), "a", "b", "x", "y").alias("a"), F.xxhash64(F.lit(4), "b", "a", "y", "x").alias("b"))


def _exact_round(g, cells: DataFrame) -> DataFrame:
    """As _round, with sorted lists for hashes: no collision, but a hub's list is in one row."""
    seen = g.arcs.join(cells.withColumnsRenamed({"id": "dst"}), "dst").groupBy("src", "cell").agg(F.count("*").alias("n"))
    around = seen.groupBy("src").agg(F.array_sort(F.collect_list(F.struct("cell", "n"))).alias("around"))
    return named(cells.join(around, cells["id"] == around["src"], "left").select("id", F.col("cell").alias("own"), "around"), "own", "around")


def refine(g, start: DataFrame | None = None, max_rounds: int | None = None, exact: bool = False) -> DataFrame:
    """The coarsest equitable partition finer than start (id, cell; default: all in one cell), or its state after max_rounds.

    Colours are 128-bit hashes. A round never joins cells again, so it is over when their number stays the same over two rounds.
    """
    g = g.stored()
    cells = start.select("id", "cell") if start is not None else g.vertices.select("id", F.lit(0).cast("long").alias("cell"))
    if exact:
        now = checkpointed(named(cells.withColumnRenamed("cell", "c"), "c"))
        count = now.select("cell").distinct().count()
        while max_rounds is None or max_rounds > 0:
            now = checkpointed(_exact_round(g, now))
            n, count = now.select("cell").distinct().count(), count
            if n == count:
                break
            count, max_rounds = n, None if max_rounds is None else max_rounds - 1
        return now
    now = cells.select("id", F.xxhash64(F.lit(5), "cell").alias("a"), F.xxhash64(F.lit(6), "cell").alias("b"))
    count, rounds = 1 if start is None else 0, 0
    while max_rounds is None or rounds < max_rounds:
        # two rounds a checkpoint: further rounds change nothing once the colouring is stable
        for _ in range(2 if max_rounds is None else min(2, max_rounds - rounds)):
            now = _round(g, now)
            rounds += 1
        now = checkpointed(now)
        n = now.select("a", "b").distinct().count()
        if n == count:
            break
        count = n
    return checkpointed(named(now, "a", "b"))


def total_degree_partition(g, init: DataFrame | None = None, max_rounds: int | None = None, exact: bool = False) -> DataFrame:
    """The stable colouring from one cell, or from init: the scalable substitute for the orbits."""
    return refine(g, init, max_rounds, exact)


def refine_rounds(g, t: int) -> DataFrame:
    """The colouring after t rounds: after one by degree, after two by the neighbours' degrees."""
    return refine(g, None, t)


def is_forest(g) -> bool:
    comps = connected_components(g).select("comp").distinct().count()
    return g.edges.count() == g.vertices.count() - comps


def forest_orbits(g) -> DataFrame:
    """Exact orbits of a forest, where the stable colouring is exact."""
    if not is_forest(g):
        raise ValueError("the graph has a cycle")
    return refine(g)


@dataclass
class Orbits:
    """A partition and what is known of it: orbit (proved) or refined (its cells may be unions of orbits)."""

    cells: DataFrame
    kind: str


def orbits(g, method: str = "auto", max_component: int | None = None) -> Orbits:
    from orbitguard.operators.exact import exact_orbits

    if method == "refined":
        return Orbits(refine(g), "refined")
    if method == "forest" or method == "auto" and is_forest(g):
        return Orbits(forest_orbits(g), "orbit")
    cells, complete = exact_orbits(g, max_component=max_component)
    return Orbits(cells, "orbit" if complete else "refined")


def orbit_of(cells: DataFrame, v: int) -> DataFrame:
    own = cells.filter(F.col("id") == v).select("cell")
    return cells.join(F.broadcast(own), "cell", "left_semi").select("id")


def is_equitable(g, cells: DataFrame) -> DataFrame:
    """Pairs of cells of which not all members of the first have equally many neighbours in the second (empty: equitable)."""
    seen = g.arcs.join(cells.select(F.col("id").alias("dst"), F.col("cell").alias("to")), "dst").groupBy("src", "to").agg(F.count("*").alias("n"))
    own = seen.join(cells.withColumnRenamed("id", "src"), "src").groupBy("cell", "to").agg(F.min("n").alias("lo"), F.max("n").alias("hi"), F.count("*").alias("members"))
    size = cells.groupBy("cell").agg(F.count("*").alias("size"))
    return own.join(size, "cell").filter("lo <> hi or members <> size").select("cell", "to")


def finer_violations(p: DataFrame, q: DataFrame) -> DataFrame:
    """Cells of p that lie in more than one cell of q (empty: p is finer)."""
    met = p.select("id", F.col("cell").alias("pc")).join(q.select("id", F.col("cell").alias("qc")), "id", "full_outer")
    return met.groupBy("pc").agg(F.countDistinct("qc").alias("n"), F.count(F.when(F.col("qc").isNull() | F.col("pc").isNull(), 1)).alias("lost")).filter("n > 1 or lost > 0")


def is_finer(p: DataFrame, q: DataFrame) -> bool:
    return finer_violations(p, q).isEmpty()


def same_partition(p: DataFrame, q: DataFrame) -> bool:
    return is_finer(p, q) and is_finer(q, p)


def meet(p: DataFrame, q: DataFrame) -> DataFrame:
    """The coarsest partition finer than both."""
    return named(p.select("id", F.col("cell").alias("pc")).join(q.select("id", F.col("cell").alias("qc")), "id"), "pc", "qc")


def is_automorphism(g, perm: DataFrame) -> bool:
    """perm(id, image) is a bijection that maps the edges onto the edges."""
    if g.vertices.join(perm, "id").select("image").distinct().join(g.vertices.withColumnRenamed("id", "image"), "image", "left_semi").count() != g.vertices.count():
        return False
    a = perm.select(F.col("id").alias("src"), F.col("image").alias("s"))
    b = perm.select(F.col("id").alias("dst"), F.col("image").alias("t"))
    moved = g.edges.join(a, "src").join(b, "dst").select(F.least("s", "t").alias("src"), F.greatest("s", "t").alias("dst"))
    return moved.exceptAll(g.edges).isEmpty() and g.edges.exceptAll(moved).isEmpty()


def is_sub_automorphism(g, cells: DataFrame) -> bool:
    """Whether automorphisms that map cells onto cells are transitive on each cell.

    A vertex is added for each cell and joined with its members; automorphisms of that graph that keep the added
    vertices apart are those of g that respect the partition, so each cell must lie in one orbit.
    """
    from orbitguard.operators.exact import exact_orbits
    from orbitguard.sources.graph import Graph

    top = g.vertices.agg(F.max("id")).first()[0] or 0
    hub = (F.col("cell") + F.lit(top + 1)).alias("cell_id")
    joined = cells.select("id", hub)
    big = Graph.of(g.edges.unionByName(joined.select(F.col("id").alias("src"), F.col("cell_id").alias("dst"))), g.vertices)
    start = big.vertices.select("id", (F.col("id") > top).cast("long").alias("cell"))
    found, complete = exact_orbits(big, init=start)
    if not complete:
        raise ValueError("too large to decide")
    return is_finer(cells, found.join(cells.select("id"), "id", "left_semi"))


def cell_stats(g, cells: DataFrame) -> DataFrame:
    """cell, size, degree (of a member), inside and outside (arcs that stay in the cell and that leave it)."""
    d = g.arcs.join(cells.select(F.col("id").alias("src"), F.col("cell").alias("c")), "src").join(cells.select(F.col("id").alias("dst"), F.col("cell").alias("to")), "dst")
    arcs = d.groupBy("c").agg(F.sum((F.col("c") == F.col("to")).cast("long")).alias("inside"), F.sum((F.col("c") != F.col("to")).cast("long")).alias("outside"), F.count("*").alias("arcs"))
    size = cells.groupBy("cell").agg(F.count("*").alias("size"))
    arc = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    return size.join(arcs, size["cell"] == arcs["c"], "left").select("cell", "size", (arc("arcs") / F.col("size")).cast("long").alias("degree"), arc("inside").alias("inside"), arc("outside").alias("outside"))
