"""What analysts measure on samples, and how far it is from the original.

Frames of many graphs carry keys (such as sample_id) beside id or src, dst; every measure runs for all keys at once.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from orbitguard.functions.hashing import keyed
from orbitguard.operators.structure import contracted_components
from orbitguard.plans.iterate import checkpointed, running_sum_by


def _keys(vertices: DataFrame) -> list[str]:
    return [c for c in vertices.columns if c != "id"]


def both_ways(edges: DataFrame) -> DataFrame:
    keys = [c for c in edges.columns if c not in ("src", "dst")]
    return edges.select(*keys, F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("a")).select(*keys, "a.src", "a.dst")


def degrees(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    keys = _keys(vertices)
    d = both_ways(edges).groupBy(*keys, F.col("src").alias("id")).agg(F.count("*").alias("f"))
    return vertices.join(d, [*keys, "id"], "left").withColumn("f", F.coalesce("f", F.lit(0)).cast("long"))


def distribution(values: DataFrame, keys: list[str]) -> DataFrame:
    """keys, value, n and cdf (share of values up to it) of a column value."""
    n = values.groupBy(*keys, "value").agg(F.count("*").alias("n"))
    upto = Window.partitionBy(*keys).orderBy("value").rowsBetween(Window.unboundedPreceding, 0)
    return n.withColumn("cdf", F.sum("n").over(upto) / F.sum("n").over(Window.partitionBy(*keys)))


def degree_distribution(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    return distribution(degrees(vertices, edges).withColumnRenamed("f", "value"), _keys(vertices))


def sampled_pairs(vertices: DataFrame, pairs: int, seed: str) -> DataFrame:
    """keys, a, b: pairs of different vertices. The 2 * pairs vertices of least keyed hash, joined in turn; in a small graph each
    vertex is met with later ones of the order until there are enough pairs or no more."""
    keys = _keys(vertices)
    r = F.row_number().over(Window.partitionBy(*keys).orderBy(keyed(seed, "id"), "id"))
    top = vertices.withColumn("r", r).filter(F.col("r") <= 2 * pairs)
    count = top.groupBy(*keys).agg(F.max("r").alias("m")) if keys else top.agg(F.max("r").alias("m"))
    left = (top.join(count, keys) if keys else top.crossJoin(F.broadcast(count))).withColumnsRenamed({"id": "a"})
    # step s joins place r with place r + s; half of the places meet each other at once
    half = F.expr("m div 2")
    steps = F.expr(f"sequence(0, greatest(0, cast(least(m - 2, {pairs} div greatest(1, m div 2)) as int)))")
    cand = left.filter(F.col("m") >= 2).withColumn("half", half).filter(F.col("r") <= F.col("half")).withColumn("s", F.explode(steps))
    cand = cand.withColumn("to", (F.col("r") - 1 + F.col("half") + F.col("s")) % F.col("m") + 1).filter("to <> r")
    met = cand.join(top.select(*keys, F.col("id").alias("b"), F.col("r").alias("to")), [*keys, "to"])
    pick = F.row_number().over(Window.partitionBy(*keys).orderBy("s", "r"))
    return met.withColumn("k", pick).filter(F.col("k") <= pairs).select(*keys, "a", "b")


def path_lengths(vertices: DataFrame, edges: DataFrame, pairs: int = 500, seed: str = "pairs") -> DataFrame:
    """keys, a, b, value: hops between sampled pairs, -1 where there is no path.

    All sources of all graphs advance together, one bit each: a level moves one row a reached vertex, whose words say which
    sources reached it, and joins them by bitwise or on the map side. It ends when all pairs have met or nothing is new.
    """
    keys = _keys(vertices)
    p = checkpointed(sampled_pairs(vertices, pairs, seed))
    number = F.row_number().over(Window.partitionBy(*keys).orderBy("a")) - 1
    sources = p.select(*keys, "a").distinct().withColumn("no", number)
    left = checkpointed(p.join(sources, [*keys, "a"]))
    words = [f"w{i}" for i in range(-(-pairs // 64))]
    bit = lambda i: F.when(F.floor(F.col("no") / 64) == i, F.expr("shiftleft(1L, cast(no % 64 as int))")).otherwise(F.lit(0).cast("long"))
    front = seen = checkpointed(sources.select(*keys, F.col("a").alias("id"), *[bit(i).alias(w) for i, w in enumerate(words)]))
    arcs = checkpointed(both_ways(edges))
    word = F.element_at(F.array(*words), (F.floor(F.col("no") / 64) + 1).cast("int"))
    hit = F.expr("shiftright(_word, cast(no % 64 as int)) & 1") == 1
    found, depth = [], 0
    while not left.isEmpty():
        depth += 1
        step = front.withColumnRenamed("id", "src").join(arcs, [*keys, "src"]).groupBy(*keys, F.col("dst").alias("id")).agg(*[F.bit_or(w).alias(w) for w in words])
        before = seen.select(*keys, "id", *[F.col(w).alias(f"_{w}") for w in words])
        new = step.join(before, [*keys, "id"], "left").select(*keys, "id", *[F.col(w).bitwiseAND(F.bitwise_not(F.coalesce(f"_{w}", F.lit(0).cast("long")))).alias(w) for w in words])
        front = checkpointed(new.filter(" or ".join(f"{w} <> 0" for w in words)))
        if front.isEmpty():
            break
        met = front.withColumnRenamed("id", "b").join(left, [*keys, "b"]).withColumn("_word", word)
        met = checkpointed(met.filter(hit).select(*keys, "a", "b", F.lit(depth).alias("value")))
        found.append(met)
        left = checkpointed(left.join(met, [*keys, "a", "b"], "left_anti"))
        seen = checkpointed(seen.unionByName(front).groupBy(*keys, "id").agg(*[F.bit_or(w).alias(w) for w in words]))
    out = left.select(*keys, "a", "b", F.lit(-1).alias("value"))
    for met in found:
        out = out.unionByName(met)
    return out


def path_length_distribution(vertices: DataFrame, edges: DataFrame, pairs: int = 500, seed: str = "pairs") -> tuple[DataFrame, DataFrame]:
    """The distribution over connected pairs, and keys, unreachable: pairs without a path."""
    keys = _keys(vertices)
    p = checkpointed(path_lengths(vertices, edges, pairs, seed))
    lost = F.sum((F.col("value") < 0).cast("long")).alias("unreachable")
    return distribution(p.filter("value >= 0").select(*keys, "value"), keys), p.groupBy(*keys).agg(lost) if keys else p.agg(lost)


def clustering(vertices: DataFrame, edges: DataFrame, low: float | None = 0.0) -> DataFrame:
    """keys, id, value: connected pairs of neighbours over all pairs; low for vertices with fewer than two neighbours."""
    keys = _keys(vertices)
    d = degrees(vertices, edges)
    e = edges.join(d.withColumnsRenamed({"id": "src", "f": "ds"}), [*keys, "src"]).join(d.withColumnsRenamed({"id": "dst", "f": "dd"}), [*keys, "dst"])
    up = (F.col("ds") < F.col("dd")) | ((F.col("ds") == F.col("dd")) & (F.col("src") < F.col("dst")))
    o = e.select(*keys, F.when(up, F.col("src")).otherwise(F.col("dst")).alias("a"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("b"))
    wedge = o.join(o.withColumnRenamed("b", "c"), [*keys, "a"]).filter("b < c")
    closed = wedge.join(edges.withColumnsRenamed({"src": "b", "dst": "c"}), [*keys, "b", "c"])
    t = closed.select(*keys, F.explode(F.array("a", "b", "c")).alias("id")).groupBy(*keys, "id").agg(F.count("*").alias("t"))
    value = F.when(F.col("f") < 2, F.lit(low)).otherwise(2.0 * F.coalesce("t", F.lit(0)) / (F.col("f") * (F.col("f") - 1)))
    return d.join(t, [*keys, "id"], "left").select(*keys, "id", value.alias("value"))


def resilience(vertices: DataFrame, edges: DataFrame, fractions: list[float]) -> DataFrame:
    """keys, fraction, share: of all vertices, those in the largest component after that fraction is removed by falling degree (ties by id).

    Degrees are those of the whole graph. All fractions run as one graph of disjoint parts.
    """
    keys = _keys(vertices)
    ranked = running_sum_by(degrees(vertices, edges), keys, [F.desc("f"), "id"], F.lit(1), "r")
    total = ranked.groupBy(*keys).agg(F.count("*").alias("total")) if keys else ranked.agg(F.count("*").alias("total"))
    ranked = checkpointed((ranked.join(total, keys) if keys else ranked.crossJoin(total)).select(*keys, "id", "r", "total"))
    parts = F.array(*[F.struct(F.lit(i).alias("part"), F.lit(float(f)).alias("fraction")) for i, f in enumerate(fractions)])
    gone = F.floor(F.round(F.col("fraction") * F.col("total"), 9))
    kept = ranked.withColumn("x", F.explode(parts)).select(*keys, "id", "r", "total", "x.part", "x.fraction").filter(F.col("r") >= gone)
    # one dense integer a vertex, part and key, so that the components of all parts come from one run
    kept = checkpointed(running_sum_by(kept, [], [*keys, "part", "id"], F.lit(1).cast("long"), "node"))
    e = edges.join(kept.select(*keys, "part", F.col("id").alias("src"), F.col("node").alias("a")), [*keys, "src"]).join(kept.select(*keys, "part", F.col("id").alias("dst"), F.col("node").alias("b")), [*keys, "part", "dst"])
    comp = contracted_components(e.select(F.col("a").alias("src"), F.col("b").alias("dst")))
    size = kept.join(comp, kept["node"] == comp["id"], "left").groupBy(*keys, "fraction", F.coalesce("comp", "node").alias("c")).agg(F.count("*").alias("n"), F.max("total").alias("total"))
    best = size.groupBy(*keys, "fraction").agg((F.max("n") / F.max("total")).alias("share"))
    every = ranked.select(*keys).distinct() if keys else ranked.agg(F.count("*").alias("_n")).filter("_n > 0").drop("_n")
    every = every.withColumn("x", F.explode(parts)).select(*keys, "x.fraction")
    return every.join(best, [*keys, "fraction"], "left").withColumn("share", F.coalesce("share", F.lit(0.0)))


def resilience_adaptive(vertices: DataFrame, edges: DataFrame, steps: int, max_vertices: int = 100_000, max_edges: int = 1_000_000) -> list[float]:
    """As resilience for one small graph, with degrees taken anew after each removal: the shares after 0, 1 .. steps removals.

    A graph beyond the bounds raises ValueError.
    """
    ids, pairs = vertices.limit(max_vertices + 1).collect(), edges.limit(max_edges + 1).collect()
    if len(ids) > max_vertices or len(pairs) > max_edges:
        raise ValueError(f"more than {max_vertices} vertices or {max_edges} edges")
    around: dict[int, set] = {r.id: set() for r in ids}
    for r in pairs:
        around[r.src].add(r.dst)
        around[r.dst].add(r.src)
    total, out = max(1, len(around)), []
    for step in range(steps + 1):
        seen, best = set(), 0
        for v in around:
            if v not in seen:
                seen.add(v)
                stack, size = [v], 0
                while stack:
                    u = stack.pop()
                    size += 1
                    new = around[u] - seen
                    seen |= new
                    stack += new
                best = max(best, size)
        out.append(best / total)
        if step < steps and around:
            top = min(around, key=lambda v: (-len(around[v]), v))
            for w in around.pop(top):
                around[w].discard(top)
    return out


# ---------------------------------------------------------------- comparison

def ks(samples: DataFrame, original: DataFrame, keys: list[str]) -> DataFrame:
    """keys, ks: the largest distance between the cumulative distributions of each sample (keys, value, n) and the original (value, n).

    The original may have some of the keys (such as property). Between two values of a sample its distribution is flat, so the distance is
    largest at one of them or just before: the original is looked up there by an equi-join, never met with every sample.
    """
    shared = [k for k in keys if k in original.columns]
    zero = F.lit(0)
    own = original.select(*shared, "value", F.col("n").alias("on"))
    values = own.unionByName(samples.select(*shared, "value").distinct().withColumn("on", zero)).groupBy(*shared, "value").agg(F.sum("on").alias("on"))
    theirs = running_sum_by(values, shared, ["value"], F.col("on"), "below")
    mine = samples.select(*keys, "value", F.col("n").alias("sn"))
    met = running_sum_by(mine, keys, ["value"], F.col("sn"), "before").join(theirs, [*shared, "value"])
    size = mine.groupBy(*keys).agg(F.sum("sn").alias("st")) if keys else mine.agg(F.sum("sn").alias("st"))
    other = own.groupBy(*shared).agg(F.sum("on").alias("ot")) if shared else own.agg(F.sum("on").alias("ot"))
    met = met.join(size, keys) if keys else met.crossJoin(size)
    met = met.join(other, shared) if shared else met.crossJoin(other)  # one row
    at = F.abs((F.col("before") + F.col("sn")) / F.col("st") - (F.col("below") + F.col("on")) / F.col("ot"))
    just_before = F.abs(F.col("before") / F.col("st") - F.col("below") / F.col("ot"))
    worst = F.round(F.max(F.greatest(at, just_before)), 9).alias("ks")
    return met.groupBy(*keys).agg(worst) if keys else met.agg(worst)


def ks_convergence(per_sample: DataFrame) -> DataFrame:
    """keys, sample_id, mean_ks: the mean of the samples up to each; every column but sample_id and ks is a key."""
    keys = [c for c in per_sample.columns if c not in ("sample_id", "ks")]
    upto = Window.partitionBy(*keys).orderBy("sample_id").rowsBetween(Window.unboundedPreceding, 0)
    return per_sample.select(*keys, "sample_id", F.round(F.avg("ks").over(upto), 9).alias("mean_ks"))


def aggregate_samples(dist: DataFrame) -> DataFrame:
    """value, mean_n, least, most over the samples of a distribution with sample_id; a value that a sample lacks counts 0."""
    count = dist.select("sample_id").distinct().agg(F.count("*").alias("samples"))
    by = dist.groupBy("value").agg(F.sum("n").alias("total"), F.min("n").alias("lo"), F.max("n").alias("most"), F.count("*").alias("seen"))
    return by.crossJoin(F.broadcast(count)).select("value", F.round(F.col("total") / F.col("samples"), 9).alias("mean_n"), F.when(F.col("seen") < F.col("samples"), 0).otherwise(F.col("lo")).alias("least"), "most")


def cost_saving(cost: DataFrame, full: DataFrame) -> DataFrame:
    """saving: one minus new edges over those of full protection."""
    return cost.crossJoin(F.broadcast(full.select(F.col("new_edges").alias("full_edges")))).withColumn("saving", F.round(1 - F.try_divide(F.col("new_edges").cast("double"), F.col("full_edges").cast("double")), 6))


def graph_stats(g) -> DataFrame:
    """One row: vertices, edges, least, most, median and mean degree."""
    from orbitguard.operators.reident import degree

    d = degree(g)
    return d.agg(F.count("*").alias("vertices"), (F.coalesce(F.sum("f"), F.lit(0)) / 2).cast("long").alias("edges"), F.min("f").alias("min_degree"), F.max("f").alias("max_degree"), F.percentile("f", F.lit(0.5)).alias("median_degree"), F.round(F.avg("f"), 6).alias("avg_degree"))


def skeleton_properties(g, pairs: int = 500, seed: str = "pairs") -> DataFrame:
    """One row: mean and longest of the sampled shortest paths."""
    p = path_lengths(g.vertices, g.edges, pairs, seed).filter("value >= 0")
    return p.agg(F.round(F.avg("value"), 6).alias("avg_path"), F.max("value").alias("longest_path"))


def hubs(g, k: int) -> DataFrame:
    """The k vertices of largest degree, ties by id."""
    from orbitguard.operators.reident import degree

    return degree(g).orderBy(F.desc("f"), "id").limit(k)
