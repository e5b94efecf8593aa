"""Structural knowledge: vertex measures, candidate sets and their power to re-identify."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from orbitguard.functions.hashing import multiset_hash
from orbitguard.operators.matching import represented
from orbitguard.operators.partition import named
from orbitguard.plans.iterate import checkpointed


def degree(g) -> DataFrame:
    """id, f: number of neighbours, 0 for isolated vertices."""
    d = g.arcs.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("f"))
    return g.vertices.join(d, "id", "left").select("id", F.coalesce("f", F.lit(0)).cast("long").alias("f"))


def triangle_rows(g, degrees: DataFrame | None = None) -> DataFrame:
    """a, b, c: every triangle once. Edges point to the end of larger degree, so no vertex has many of them and hubs make no wedges."""
    d = degree(g) if degrees is None else degrees
    e = g.edges.join(d.withColumnsRenamed({"id": "src", "f": "ds"}), "src").join(d.withColumnsRenamed({"id": "dst", "f": "dd"}), "dst")
    up = (F.col("ds") < F.col("dd")) | ((F.col("ds") == F.col("dd")) & (F.col("src") < F.col("dst")))
    o = e.select(F.when(up, F.col("src")).otherwise(F.col("dst")).alias("a"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("b"))
    wedge = o.join(o.withColumnRenamed("b", "c"), "a").filter("b < c")
    return wedge.join(g.edges, (F.col("b") == F.col("src")) & (F.col("c") == F.col("dst"))).select("a", "b", "c")


def triangles(g, degrees: DataFrame | None = None) -> DataFrame:
    """id, f: triangles through the vertex."""
    t = triangle_rows(g, degrees).select(F.explode(F.array("a", "b", "c")).alias("id")).groupBy("id").agg(F.count("*").alias("f"))
    return g.vertices.join(t, "id", "left").select("id", F.coalesce("f", F.lit(0)).cast("long").alias("f"))


def degree_sequence(g, desc: bool = False, as_hash: bool = False) -> DataFrame:
    """id, f: the neighbours' degrees in order. as_hash: a multiset hash instead, whose cost at a hub is one row a degree."""
    d = degree(g).withColumnsRenamed({"id": "dst", "f": "d"})
    met = g.arcs.join(d, "dst")
    if as_hash:
        s = met.groupBy("src", "d").agg(F.count("*").alias("n")).groupBy("src").agg(multiset_hash("d", "n").alias("f"))
        return g.vertices.join(s, g.vertices["id"] == s["src"], "left").select("id", F.coalesce("f", F.lit(0)).alias("f"))
    s = met.groupBy("src").agg(F.sort_array(F.collect_list("d"), asc=not desc).alias("f"))
    return g.vertices.join(s, g.vertices["id"] == s["src"], "left").select("id", F.coalesce("f", F.array().cast("array<long>")).alias("f"))


def combine(*features: DataFrame) -> DataFrame:
    """id, f: the tuple of several measures."""
    out = features[0].withColumnRenamed("f", "f0")
    for i, x in enumerate(features[1:], 1):
        out = out.join(x.withColumnRenamed("f", f"f{i}"), "id")
    return out.select("id", F.struct(*[f"f{i}" for i in range(len(features))]).alias("f"))


# ---------------------------------------------------------------- knowledge and candidates

def knows_min_degree(t: int) -> Column:
    """At least t neighbours; for features with a column degree."""
    return F.col("degree") >= t


def knows_nbr_degree(j: int, d: int) -> Column:
    """Exactly j neighbours of degree d; for features with a column sequence."""
    return F.size(F.filter("sequence", lambda x: x == d)) == j


def knowledge_features(g) -> DataFrame:
    """id, degree, sequence: what the predicates speak about."""
    return degree(g).withColumnRenamed("f", "degree").join(degree_sequence(g).withColumnRenamed("f", "sequence"), "id")


def candidate_set(features: DataFrame, knowledge: Column) -> DataFrame:
    return features.filter(knowledge).select("id")


def reid_probability(features: DataFrame) -> DataFrame:
    """id, candidates (vertices of equal measure), probability of a right guess, unique."""
    n = F.count("*").over(Window.partitionBy("f"))
    return features.withColumn("candidates", n).select("id", "candidates", (1.0 / F.col("candidates")).alias("probability"), (F.col("candidates") == 1).alias("unique"))


def measure_partition(features: DataFrame) -> DataFrame:
    return named(features, "f")


def orbit_bound_violations(cells: DataFrame, features: DataFrame) -> DataFrame:
    """Cells whose members differ in the measure; there are none if the cells are orbits."""
    return cells.join(features, "id").groupBy("cell").agg(F.count_distinct("f").alias("values")).filter("values > 1")


def _sizes(cells: DataFrame) -> DataFrame:
    return cells.groupBy("cell").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum((F.col("n") == 1).cast("long")), F.lit(0)).alias("singles"), F.coalesce(F.sum(F.col("n").cast("decimal(38,0)") * (F.col("n") - 1)), F.lit(0)).cast("decimal(38,0)").alias("pairs"))


def reid_power(features: DataFrame, cells: DataFrame) -> DataFrame:
    """One row: unique vertices and exchangeable pairs by the measure and by the cells; r and s, their ratios (null where undefined)."""
    a = _sizes(measure_partition(features)).withColumnsRenamed({"singles": "unique_by_measure", "pairs": "pairs_by_measure"})
    b = _sizes(cells).withColumnsRenamed({"singles": "unique_by_cell", "pairs": "pairs_by_cell"})
    return _ratios(a.crossJoin(b))  # one row each


def _ratios(both: DataFrame) -> DataFrame:
    ratio = lambda x, y: F.round(F.try_divide(F.col(x).cast("double"), F.col(y).cast("double")), 6)
    return both.withColumns({"r": ratio("unique_by_measure", "unique_by_cell"), "s": ratio("pairs_by_cell", "pairs_by_measure")})


def feature_table(g) -> DataFrame:
    """id, degree, triangles and sequence (128 bits that stand for the neighbours' degrees): all measures from one table of degrees."""
    d = checkpointed(degree(g))
    met = g.arcs.join(d.withColumnsRenamed({"id": "dst", "f": "d"}), "dst").groupBy("src", "d").agg(F.count("*").alias("n"))
    s = met.groupBy(F.col("src").alias("id")).agg(F.concat_ws(":", multiset_hash("d", "n", salt=1), multiset_hash("d", "n", salt=2)).alias("sequence"))
    t = triangles(g, d).withColumnRenamed("f", "triangles")
    return d.withColumnRenamed("f", "degree").join(t, "id").join(s, "id", "left").withColumn("sequence", F.coalesce("sequence", F.lit("")))


def measure_sizes(features: DataFrame) -> DataFrame:
    """measure, n: for degree, triangles, sequence and combined (sequence and triangles) the size of each class of equal values."""
    text = lambda c: F.col(c).cast("string")
    kinds = {"degree": text("degree"), "triangles": text("triangles"), "sequence": F.col("sequence"), "combined": F.concat_ws("/", "sequence", text("triangles"))}
    each = features.select(F.explode(F.array(*[F.struct(F.lit(m).alias("measure"), v.alias("f")) for m, v in kinds.items()])).alias("x")).select("x.*")
    return each.groupBy("measure", "f").agg(F.count("*").alias("n"))


def reid_powers(features: DataFrame, cells: DataFrame) -> DataFrame:
    """As reid_power, a row for each measure of a feature_table, in one pass."""
    singles = F.sum((F.col("n") == 1).cast("long")).alias("unique_by_measure")
    pairs = F.sum(F.col("n").cast("decimal(38,0)") * (F.col("n") - 1)).cast("decimal(38,0)").alias("pairs_by_measure")
    a = measure_sizes(features).groupBy("measure").agg(singles, pairs)
    return _ratios(a.crossJoin(_sizes(cells).withColumnsRenamed({"singles": "unique_by_cell", "pairs": "pairs_by_cell"})))  # one row


# ---------------------------------------------------------------- neighbourhoods

def ego_signature(g, exact: bool = False) -> DataFrame:
    """id, f: a signature of the graph that a vertex and its neighbours induce, the vertex marked.

    By default the centre's degree, the triangles through it and, for each neighbour, how many other neighbours it knows, twice
    refined. exact: the least id of a vertex with an isomorphic neighbourhood; candidates by signature, decided locally.
    """
    arcs = g.arcs
    spoke = arcs.select(F.col("src").alias("id"), F.col("dst").alias("v"))
    # v - w is on id's rim if the three are a triangle: so rims cost what triangles cost, not a wedge for each pair around a hub
    turns = [F.struct(F.col(i).alias("id"), F.col(v).alias("v"), F.col(w).alias("w")) for i, v, w in permutations("abc")]
    rim = checkpointed(triangle_rows(g)).select(F.explode(F.array(*turns)).alias("r")).select("r.*")
    inner = spoke.join(rim.groupBy("id", "v").agg(F.count("*").alias("k")), ["id", "v"], "left").withColumn("k", F.coalesce("k", F.lit(0)))
    near = rim.join(inner.withColumnsRenamed({"v": "w", "k": "kw"}), ["id", "w"]).groupBy("id", "v").agg(F.sum(F.xxhash64("kw") % (1 << 40)).alias("h"))
    each = inner.join(near, ["id", "v"], "left").groupBy("id").agg(F.count("*").alias("n"), F.sum(F.xxhash64("k", F.coalesce("h", F.lit(0))) % (1 << 40)).alias("x"))
    sig = g.vertices.join(each, "id", "left").select("id", F.xxhash64(F.coalesce("n", F.lit(0)), F.coalesce("x", F.lit(0))).alias("f"))
    if not exact:
        return sig
    # neighbourhoods without a rim are stars, alike if they are equally large: settled without a search
    some = rim.select("id").distinct()
    plain = sig.join(some, "id", "left_anti")
    named_stars = named(plain, "f").withColumnRenamed("cell", "f")
    ego = spoke.join(some, "id", "left_semi").groupBy("id").agg(F.array_sort(F.collect_list("v")).alias("spokes"))
    ego = ego.join(rim.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("v", "w"))).alias("rim")), "id").join(sig, "id")
    rows = ego.select(F.col("id").alias("name"), "f", F.struct("spokes", "rim").alias("payload"))
    found = represented(rows, ["f"], F.size("payload.rim"), _same_ego, "boolean")
    return named_stars.unionByName(found.select(F.col("name").alias("id"), F.col("rep").alias("f")))


def _ego(payload) -> tuple[dict, dict]:
    """The neighbourhood with its centre as -1."""
    adj: dict = {-1: [int(v) for v in payload["spokes"]]}
    for v in adj[-1]:
        adj[v] = [-1]
    for p in payload["rim"]:
        adj[int(p["v"])].append(int(p["w"]))
    return adj, {v: int(v == -1) for v in adj}


def _same_ego(own, other) -> bool | None:
    from orbitguard.operators.exact import isomorphism

    a, ca = _ego(own)
    b, cb = _ego(other)
    return True if isomorphism(a, b, ca, cb) is not None else None


def anonymity_level(features: DataFrame) -> int:
    """The least number of vertices that share a value; 0 for an empty graph."""
    return features.groupBy("f").agg(F.count("*").alias("n")).agg(F.min("n")).first()[0] or 0
