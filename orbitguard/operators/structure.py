"""Graph primitives: connected components, breadth-first levels, hops, induced subgraphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.plans.iterate import checkpointed


#: Rows up to which one task may hold all rows of a key; heavier keys are few and go round the shuffle.
HEAVY = 100_000


def looked_up(left: DataFrame, key: str, right: DataFrame, rows: int, how: str = "inner") -> DataFrame:
    """left joined with right, which has each key once. Of rows rows of left a key that has more than HEAVY is one of at most
    rows / HEAVY: those keys' rows of right are broadcast, so that a hub's followers stay where they are."""
    if rows <= HEAVY:
        return left.join(right, key, how)
    heavy = checkpointed(left.groupBy(key).agg(F.count("*").alias("_n")).filter(F.col("_n") > HEAVY).select(key))
    if heavy.isEmpty():
        return left.join(right, key, how)
    few = F.broadcast(checkpointed(right.join(F.broadcast(heavy), key, "left_semi")))
    hubs = F.broadcast(heavy)
    return left.join(hubs, key, "left_anti").join(right, key, how).unionByName(left.join(hubs, key, "left_semi").join(few, key, how))


def contracted_components(edges: DataFrame) -> DataFrame:
    """id, comp for every end of an edge (src, dst): comp is the least id of its component.

    Each round joins a vertex to its least neighbour, follows two pointers and contracts the edges, so the edge set
    shrinks geometrically and a star is done in one round. A hub is met by partial aggregation and by broadcast only.
    """
    left = checkpointed(edges.filter("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct())
    found = None
    while n := left.count():
        arcs = left.unionByName(left.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        up = arcs.groupBy("src").agg(F.min("dst").alias("n")).select(F.col("src").alias("id"), F.least("src", "n").alias("up"))
        up = up if n <= HEAVY else checkpointed(up)
        for _ in range(2):
            over = up.select(F.col("id").alias("up"), F.col("up").alias("further"))
            up = looked_up(up, "up", over, n, "left").select("id", F.coalesce("further", "up").alias("up"))
        up = checkpointed(up)
        ends = looked_up(left, "src", up.withColumnsRenamed({"id": "src", "up": "a"}), n)
        ends = looked_up(ends, "dst", up.withColumnsRenamed({"id": "dst", "up": "b"}), n)
        left = checkpointed(ends.filter("a <> b").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct())
        if found is None:
            found, ids = up.withColumnRenamed("up", "comp"), n
        else:
            found = looked_up(found, "comp", up.select(F.col("id").alias("comp"), "up"), ids, "left").select("id", F.coalesce("up", "comp").alias("comp"))
            found = found if ids <= HEAVY else checkpointed(found)
    if found is None:
        return left.select(F.col("src").alias("id"), F.col("dst").alias("comp"))
    return checkpointed(found)


def connected_components(g) -> DataFrame:
    """id, comp for all vertices; an isolated vertex is its own component."""
    found = contracted_components(g.edges)
    return g.vertices.join(found, "id", "left").select("id", F.coalesce("comp", "id").alias("comp"))


def component_sizes(g) -> DataFrame:
    return connected_components(g).groupBy("comp").agg(F.count("*").alias("size"))


def largest_component(g):
    """The subgraph of the largest component; of equal ones, that of the least id."""
    from orbitguard.sources.graph import Graph

    comp = checkpointed(connected_components(g))
    top = comp.groupBy("comp").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "comp").limit(1)
    ids = comp.join(F.broadcast(top), "comp").select("id")
    return Graph(ids, g.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi"))


def induced(g, ids: DataFrame):
    """The subgraph of some vertices: two semi-joins."""
    from orbitguard.sources.graph import Graph

    e = g.edges.join(ids.select(F.col("id").alias("src")), "src", "left_semi").join(ids.select(F.col("id").alias("dst")), "dst", "left_semi")
    return Graph(g.vertices.join(ids.select("id"), "id", "left_semi"), e.select("src", "dst"))


def bfs(arcs: DataFrame, sources: DataFrame, max_depth: int | None = None) -> DataFrame:
    """Hop distances from sources, whose columns beside id are keys that run apart: keys, id, depth.

    One frontier join and one anti-join a level; arcs may have the same keys (then they are joined on as well).
    """
    keys = [c for c in sources.columns if c != "id"]
    shared = [c for c in keys if c in arcs.columns]
    seen = front = checkpointed(sources.withColumn("depth", F.lit(0)))
    depth = 0
    while max_depth is None or depth < max_depth:
        depth += 1
        step = front.withColumnRenamed("id", "src").drop("depth").join(arcs, ["src", *shared]).select(*keys, F.col("dst").alias("id")).distinct()
        front = checkpointed(step.join(seen, [*keys, "id"], "left_anti").withColumn("depth", F.lit(depth)).select(*sources.columns, "depth"))
        if front.isEmpty():
            break
        seen = checkpointed(seen.unionByName(front)) if depth % 4 == 0 else seen.unionByName(front)
    return seen


def k_hop(g, v: int, k: int) -> DataFrame:
    """Vertices within k hops of v, with their distance."""
    return bfs(g.arcs, g.vertices.filter(F.col("id") == v), k)


def complement_degree(g) -> DataFrame:
    """Degrees in the complement graph, without building it."""
    n = g.vertices.count()
    d = g.arcs.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree"))
    return g.vertices.join(d, "id", "left").select("id", (F.lit(n - 1) - F.coalesce("degree", F.lit(0))).alias("degree"))
