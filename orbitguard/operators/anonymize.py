"""Anonymisation by copying cells, in closed form.

A cell with m instances (itself and m - 1 copies) turns an edge between different cells into all pairs of instances and an edge inside a
cell into one edge an instance. So copying is one expansion, its cost is known before, and the order of cells is irrelevant.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbitguard.functions.hashing import copies_needed, keyed
from orbitguard.operators.partition import cell_stats
from orbitguard.plans.iterate import checkpointed, dense_rank_by, running_sum_by
from orbitguard.sources.graph import Graph


@dataclass
class AnonGraph:
    """vertices(id, copy, cell) and edges(src, src_copy, dst, dst_copy); copy 0 is the original."""

    vertices: DataFrame
    edges: DataFrame
    _bases: DataFrame | None = None

    def bases(self) -> DataFrame:
        """id, base: with the instances of all smaller ids before it, base + copy is a dense number."""
        if self._bases is None:
            m = self.vertices.groupBy("id").agg(F.count("*").alias("m"))
            self._bases = checkpointed(running_sum_by(m, [], ["id"], F.col("m"), "base").select("id", F.col("base").cast("long").alias("base")))
        return self._bases

    def flat(self) -> tuple[Graph, DataFrame]:
        """One id a vertex, 0 .. n - 1 in the order of (id, copy), and its partition under least ids. publish() hides the order."""
        base = self.bases()
        e = self.edges.join(base.withColumnsRenamed({"id": "src", "base": "sb"}), "src").join(base.withColumnsRenamed({"id": "dst", "base": "db"}), "dst")
        a, b = F.col("sb") + F.col("src_copy"), F.col("db") + F.col("dst_copy")
        v = self.vertices.join(base, "id").select("cell", (F.col("base") + F.col("copy")).alias("id"))
        cells = v.join(v.groupBy("cell").agg(F.min("id").alias("name")), "cell").select("id", F.col("name").alias("cell"))
        return Graph(cells.select("id"), e.select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"))), cells


def naive_anonymize(g: Graph, seed: str = "anon") -> tuple[Graph, DataFrame]:
    """Fresh ids 0 .. n-1 in the order of a keyed hash, and the private map (id, pub_id)."""
    mapping = dense_rank_by(g.vertices.withColumn("h", keyed(seed, "id")), ["h", "id"], "pub_id").select("id", "pub_id")
    e = g.edges.join(mapping.select(F.col("id").alias("src"), F.col("pub_id").alias("a")), "src").join(mapping.select(F.col("id").alias("dst"), F.col("pub_id").alias("b")), "dst")
    return Graph(mapping.select(F.col("pub_id").alias("id")), e.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))), mapping


def copy_cells(g: Graph, cells: DataFrame, instances: DataFrame, keys: tuple[str, ...] = ()) -> AnonGraph:
    """instances(cell, m): cells not named have one. With keys, instances has these columns too and each key is a graph of its own."""
    m = instances.select(*keys, "cell", F.col("m").cast("int").alias("m"))
    if keys:
        here = cells.join(m, "cell")
    else:
        here = cells.join(m, "cell", "left").withColumn("m", F.coalesce("m", F.lit(1)))
    copies = F.sequence(F.lit(0), F.col("m") - 1)
    v = here.select(*keys, "id", F.explode(copies).alias("copy"), "cell")
    a = here.select(*keys, F.col("id").alias("src"), F.col("cell").alias("sc"), F.col("m").alias("sm"))
    b = here.select(*keys, F.col("id").alias("dst"), F.col("cell").alias("dc"), F.col("m").alias("dm"))
    e = g.edges.join(a, "src").join(b, ["dst", *keys])
    e = e.withColumn("src_copy", F.explode(F.sequence(F.lit(0), F.col("sm") - 1)))
    e = e.withColumn("dst_copy", F.explode(F.when(F.col("sc") == F.col("dc"), F.array("src_copy")).otherwise(F.sequence(F.lit(0), F.col("dm") - 1))))
    return AnonGraph(v, e.select(*keys, "src", "src_copy", "dst", "dst_copy"))


def copied_degrees(g: Graph, cells: DataFrame, instances: DataFrame) -> DataFrame:
    """cell, size and degree of its members once all cells have so many instances(cell, m): a neighbour outside the own cell is met in all of its."""
    around = g.arcs.join(cells.withColumnsRenamed({"id": "src", "cell": "own"}), "src").join(cells.withColumnsRenamed({"id": "dst"}), "dst").join(instances, "cell")
    degree = around.groupBy("src", "own").agg(F.sum(F.when(F.col("own") == F.col("cell"), 1).otherwise(F.col("m"))).alias("degree"))
    degree = degree.groupBy(F.col("own").alias("cell")).agg(F.max("degree").alias("degree"))
    size = cells.groupBy("cell").agg(F.count("*").alias("n")).join(instances, "cell").select("cell", (F.col("n") * F.col("m")).alias("size"))
    return size.join(degree, "cell", "left").select("cell", "size", F.coalesce("degree", F.lit(0).cast("long")).alias("degree"))


def copy_cell(g: Graph, cells: DataFrame, cell: int, times: int = 1) -> AnonGraph:
    return copy_cells(g, cells, g.vertices.sparkSession.createDataFrame([(cell, 1 + times)], "cell long, m int"))


# ---------------------------------------------------------------- requirements

def need_k(stats: DataFrame, k: int) -> DataFrame:
    return stats.select("cell", F.lit(k).cast("int").alias("need"))


def exclude_hubs(stats: DataFrame, k: int, delta: int) -> DataFrame:
    """Cells of degree above delta need no protection."""
    return stats.select("cell", F.when(F.col("degree") > delta, 1).otherwise(k).cast("int").alias("need"))


def hub_thresholds(stats: DataFrame, shares: list[float]) -> dict[float, int]:
    """By share, the degree of the vertex at rank floor(share * n) + 1 in falling order: cells above it are exempt, ties at it are not."""
    from pyspark.sql import Window

    hist = stats.groupBy("degree").agg(F.sum("size").alias("n"))  # one row a degree
    upto = hist.select("degree", F.sum("n").over(Window.orderBy(F.desc("degree"))).alias("upto"), F.sum("n").over(Window.partitionBy()).alias("total"))
    hit = upto.agg(*[F.max(F.when(F.col("upto") > F.floor(F.lit(float(s)) * F.col("total")), F.col("degree"))) for s in shares]).first() if shares else ()
    return {s: int(d) if d is not None else 0 for s, d in zip(shares, hit)}


def hub_threshold(stats: DataFrame, share: float) -> int:
    return hub_thresholds(stats, [share])[share]


def exclude_top_fraction(stats: DataFrame, k: int, share: float) -> DataFrame:
    return exclude_hubs(stats, k, hub_threshold(stats, share))


def need_inverse_degree(stats: DataFrame, k: int) -> DataFrame:
    """ceil(k / log2(1 + degree)), for degree 0 k: the more neighbours, the less protection."""
    need = F.when(F.col("degree") == 0, k).otherwise(F.ceil(k / F.round(F.log2(1.0 + F.col("degree")), 9)))
    return stats.select("cell", F.greatest(F.lit(1), need).cast("int").alias("need"))


def need_steps(stats: DataFrame, steps: list[tuple[int, int]]) -> DataFrame:
    """steps (degree up to, need), in order; 1 beyond the last."""
    need = F.lit(1)
    for upto, k in sorted(steps, reverse=True):
        need = F.when(F.col("degree") <= upto, k).otherwise(need)
    return stats.select("cell", need.cast("int").alias("need"))


def need_column(stats: DataFrame, need: Column) -> DataFrame:
    """Any column over cell, size, degree, inside and outside."""
    return stats.select("cell", need.cast("int").alias("need"))


def falls_with_degree(stats: DataFrame, need: DataFrame) -> bool:
    """Whether a larger degree never needs more."""
    from pyspark.sql import Window

    by = stats.join(need, "cell").groupBy("degree").agg(F.min("need").alias("lo"), F.max("need").alias("hi"))
    least = F.min("lo").over(Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, -1))
    return by.withColumn("before", least).filter("hi > before").isEmpty()


def instances_of(stats: DataFrame, need: DataFrame) -> DataFrame:
    return stats.join(need, "cell").select("cell", copies_needed(F.col("size"), F.col("need")).cast("int").alias("m"))


def f_symmetrize(g: Graph, cells: DataFrame, need: DataFrame) -> AnonGraph:
    """Cells get the copies that need(cell, need) asks for."""
    return copy_cells(g, cells, checkpointed(instances_of(cell_stats(g, cells), need)))


def k_symmetrize(g: Graph, cells: DataFrame, k: int) -> AnonGraph:
    """Every cell gets at least k members: the constant requirement."""
    return copy_cells(g, cells, checkpointed(ksym_instances(cells, k)))


def k_symmetrize_minimal(g: Graph, cells: DataFrame, k: int) -> tuple[AnonGraph, DataFrame]:
    """As few vertices as possible: the backbone's cells are copied, at least as often as the graph has them, so that it stays inside.

    Returns the copied backbone and, for each backbone cell, its size, the graph's and the instances.
    """
    from orbitguard.operators.backbone import backbone

    b = backbone(g, cells)
    m = F.greatest(F.col("mu"), F.ceil(F.lit(k) / F.col("b_size")))
    plan = checkpointed(b.stats.select("cell", "b_size", "v_size", m.cast("int").alias("m")))
    return copy_cells(b.graph, b.cells, plan.select("cell", "m")), plan


# ---------------------------------------------------------------- cost and checks

def predict_costs(g: Graph, cells: DataFrame, plans: DataFrame, keys: list[str]) -> DataFrame:
    """keys, new_vertices, new_edges and total of many plans (keys, cell, m), exact, without making any of them.

    The edges are counted once by the pair of their cells; plans meet those counts. A cell that a plan does not name has one instance.
    """
    dec = lambda c: c.cast("decimal(38,0)")
    m = plans.select(*keys, "cell", dec(F.col("m")).alias("m"))
    which = plans.select(*keys).distinct() if keys else None
    every = lambda df: df.crossJoin(F.broadcast(which)) if keys else df  # noqa: E731  # as many as there are plans
    one = dec(F.lit(1))
    size = every(cells.groupBy("cell").agg(F.count("*").alias("size")))
    v = size.join(m, [*keys, "cell"], "left").withColumn("new", dec(F.col("size") * (F.coalesce("m", one) - 1)))
    e = g.edges.join(cells.withColumnsRenamed({"id": "src", "cell": "sc"}), "src").join(cells.withColumnsRenamed({"id": "dst", "cell": "dc"}), "dst")
    e = every(e.groupBy("sc", "dc").agg(F.count("*").alias("n")))
    e = e.join(m.withColumnsRenamed({"cell": "sc", "m": "sm"}), [*keys, "sc"], "left").join(m.withColumnsRenamed({"cell": "dc", "m": "dm"}), [*keys, "dc"], "left")
    sm, dm = F.coalesce("sm", one), F.coalesce("dm", one)
    e = e.withColumn("new", dec(F.col("n") * dec(F.when(F.col("sc") == F.col("dc"), sm).otherwise(dec(sm * dm)) - 1)))
    zero = dec(F.lit(0))
    total = lambda df, name: (df.groupBy(*keys) if keys else df).agg(dec(F.coalesce(F.sum("new"), zero)).alias(name))
    v, e = total(v, "new_vertices"), total(e, "new_edges")
    if keys:
        both = which.join(v, keys, "left").join(e, keys, "left").select(*keys, *[F.coalesce(c, zero).alias(c) for c in ("new_vertices", "new_edges")])
    else:
        both = v.crossJoin(e)
    return both.withColumn("total", dec(F.col("new_vertices") + F.col("new_edges")))


def predict_cost(g: Graph, cells: DataFrame, instances: DataFrame) -> DataFrame:
    """One row: new_vertices, new_edges and total, exact, without making any of them."""
    return predict_costs(g, cells, instances, [])


def ksym_instances_of_sizes(sizes: DataFrame, k: int) -> DataFrame:
    return sizes.select("cell", copies_needed("size", k).cast("int").alias("m"))


def ksym_instances(cells: DataFrame, k: int) -> DataFrame:
    return ksym_instances_of_sizes(cells.groupBy("cell").agg(F.count("*").alias("size")), k)


def symmetry_level(cells: DataFrame) -> int:
    """The least cell size: the k that is reached."""
    return cells.groupBy("cell").agg(F.count("*").alias("n")).agg(F.min("n")).first()[0] or 0


def is_k_symmetric(cells: DataFrame, k: int) -> bool:
    return cells.isEmpty() or symmetry_level(cells) >= k


def unmet(cells: DataFrame, need: DataFrame) -> DataFrame:
    """Cells smaller than they need to be (empty: f-symmetric)."""
    return cells.groupBy("cell").agg(F.count("*").alias("n")).join(need, "cell").filter("n < need")


def certify_copies(anon: AnonGraph) -> DataFrame:
    """Edges that the shift of all copies (a to a + 1, around) does not map onto edges (empty: it is an automorphism)."""
    m = anon.vertices.groupBy("id").agg((F.max("copy") + 1).alias("m"))
    e = anon.edges.join(m.withColumnsRenamed({"id": "src", "m": "sm"}), "src").join(m.withColumnsRenamed({"id": "dst", "m": "dm"}), "dst")
    moved = e.select("src", ((F.col("src_copy") + 1) % F.col("sm")).alias("src_copy"), "dst", ((F.col("dst_copy") + 1) % F.col("dm")).alias("dst_copy"))
    return moved.exceptAll(anon.edges)


def missing_originals(anon: AnonGraph, g: Graph) -> DataFrame:
    """Edges of the original that its copy 0 lacks (empty: it is contained)."""
    return g.edges.join(anon.edges.filter("src_copy = 0 and dst_copy = 0").select("src", "dst"), ["src", "dst"], "left_anti")


def relabelled(anon: AnonGraph, seed: str) -> tuple[Graph, DataFrame]:
    """The graph and its partition under fresh ids that say nothing of copies. Cells are named by their least fresh id."""
    v = dense_rank_by(anon.vertices.withColumn("h", keyed(seed, "id", "copy")), ["h", "id", "copy"], "pub_id")
    name = v.groupBy("cell").agg(F.min("pub_id").alias("name"))
    cells = v.join(name, "cell").select(F.col("pub_id").alias("id"), F.col("name").alias("cell"))
    ends = v.select("id", "copy", "pub_id")
    e = anon.edges.join(ends.withColumnsRenamed({"id": "src", "copy": "src_copy", "pub_id": "a"}), ["src", "src_copy"]).join(ends.withColumnsRenamed({"id": "dst", "copy": "dst_copy", "pub_id": "b"}), ["dst", "dst_copy"])
    return Graph(cells.select("id"), e.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))), cells


def publish(anon: AnonGraph, path: str, n: int, seed: str = "publish") -> None:
    """Writes what is made public: graph and partition under fresh ids, and the original's number of vertices."""
    from orbitguard.sources.io import write_published

    g, cells = relabelled(anon, seed)
    write_published(path, g, cells, n)
