"""The graph type and its builders from the given tables.

A graph is undirected and simple: vertices(id) and edges(src, dst) with src < dst, distinct and without loops. Ids of derived
graphs are key * 16 + tag; keys of strings are the upper 48 bits of their md5, so that other engines compute the same.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from orbitguard.plans.iterate import checkpointed, partitions_for

#: The tag of each kind of vertex.
TAGS = {"region": 0, "nation": 1, "customer": 2, "supplier": 3, "part": 4, "order": 5, "event": 6, "user": 7, "document": 8, "line": 9, "page": 10, "target": 11, "event_type": 12, "vector": 13, "turn": 14, "cell": 15}


def vid(key: str | Column, kind: str) -> Column:
    """The vertex id of an integer key."""
    return ((F.col(key) if isinstance(key, str) else key).cast("long") * 16 + TAGS[kind]).cast("long")


def string_key(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("long")


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table, cut to some columns; the cut and filters behind it reach the scan."""
    t = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return t.select(*columns) if columns else t


@dataclass
class Graph:
    vertices: DataFrame
    edges: DataFrame
    #: Where the vertices are the ends of the edges and these (if any): stored() then makes the edges once.
    beside: DataFrame | None = None
    derived: bool = False
    kept: bool = False

    def __post_init__(self):
        for df, names in ((self.vertices, ["id"]), (self.edges, ["src", "dst"])):
            if df.columns != names or any(t != "bigint" for _, t in df.dtypes):
                raise ValueError(f"columns {names} of type bigint are needed, not {df.dtypes}")

    @staticmethod
    def of(edges: DataFrame, vertices: DataFrame | None = None) -> Graph:
        """The canonical form of any pairs: ends ordered, loops and repeats dropped, nulls dropped; further vertices are kept as isolated."""
        pairs = edges.select(F.col(edges.columns[0]).cast("long").alias("a"), F.col(edges.columns[1]).cast("long").alias("b")).filter("a is not null and b is not null")
        e = pairs.filter("a <> b").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()
        more = None if vertices is None else vertices.select(F.col(vertices.columns[0]).cast("long").alias("id")).filter("id is not null")
        return Graph._of_edges(e, more)

    @staticmethod
    def _of_edges(e: DataFrame, more: DataFrame | None) -> Graph:
        ids = e.select(F.explode(F.array("src", "dst")).alias("id"))
        return Graph((ids if more is None else ids.unionByName(more)).distinct(), e, more, True)

    @property
    def arcs(self) -> DataFrame:
        """Both directions of every edge: one scan, no self-join."""
        return self.edges.select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("a")).select("a.src", "a.dst")

    def stored(self) -> Graph:
        """Vertices and edges written to the shared folder once, for iterations that read them again."""
        if self.kept:
            return self
        e = checkpointed(self.edges)
        v = Graph._of_edges(e, self.beside).vertices if self.derived else self.vertices
        return Graph(checkpointed(v), e, kept=True)

    def register(self, name: str) -> None:
        """Temporary views name_vertices, name_edges and name_arcs."""
        for part in ("vertices", "edges", "arcs"):
            getattr(self, part).createOrReplaceTempView(f"{name}_{part}")


# ---------------------------------------------------------------- general builders

def from_pairs(df: DataFrame, a: Column, b: Column, vertices: DataFrame | None = None) -> Graph:
    return Graph.of(df.select(a.alias("a"), b.alias("b")), vertices)


def from_bipartite(df: DataFrame, left: str, left_kind: str, right: str, right_kind: str) -> Graph:
    return from_pairs(df, vid(left, left_kind), vid(right, right_kind))


def from_co_occurrence(df: DataFrame, key: str, item: str, kind: str, least: int = 1, top: int | None = None) -> Graph:
    """Items that occur under one key, at least so many times; with top, the most frequent pairs only (ties by id)."""
    rows = df.select(key, vid(item, kind).alias("v")).distinct()
    pairs = rows.withColumnRenamed("v", "a").join(rows.withColumnRenamed("v", "b"), key).filter("a < b").groupBy("a", "b").agg(F.count("*").alias("n"))
    pairs = pairs.filter(F.col("n") >= least)
    if top is not None:
        pairs = pairs.orderBy(F.desc("n"), "a", "b").limit(top)
    return Graph.of(pairs.select("a", "b"))


def from_sequence(df: DataFrame, key: str, place: str, node: Column) -> Graph:
    """Each row joined with the next of its key; single rows stay as isolated vertices."""
    after = F.lead("v").over(Window.partitionBy(key).orderBy(place))
    rows = df.select(key, place, node.alias("v"))
    return Graph.of(rows.withColumn("w", after).select("v", "w"), rows.select("v"))


#: Vectors of a block, rows of one that meet another at once, and what cosines summed in another order may differ by, with their nine digits.
KNN_BLOCK, KNN_ROWS, KNN_SLACK = 4096, 512, 3e-9


def nearest(x: np.ndarray, ids: np.ndarray, y: np.ndarray, others: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """id, to, cos: for each row of x the k rows of y of largest cosine to nine digits, ties by id, itself left out.

    A matrix product says which rows may be among them; these are summed in order, as SQL sums them. Null cosines come last.
    """
    norm = lambda v: np.sqrt(np.add.accumulate(v * v, axis=1)[:, -1])
    nx, ny = norm(x), norm(y)
    found = [(ids[:0], others[:0], nx[:0])]
    with np.errstate(invalid="ignore", divide="ignore"):
        for at in range(0, len(x), KNN_ROWS):
            rough = (x[at : at + KNN_ROWS] @ y.T) / (nx[at : at + KNN_ROWS, None] * ny)
            rough[~np.isfinite(rough)] = -2.0
            rough[ids[at : at + KNN_ROWS, None] == others] = -np.inf
            most = min(k, len(others))
            least = np.partition(rough, len(others) - most, axis=1)[:, len(others) - most] - KNN_SLACK
            for r in range(len(rough)):
                may = np.flatnonzero((rough[r] >= least[r]) & (ids[at + r] != others))
                cos = np.add.accumulate(x[at + r] * y[may], axis=1)[:, -1] / (nx[at + r] * ny[may])
                top = np.lexsort((others[may], -np.where(np.isfinite(cos), np.round(cos, 9), -2.0)))[:k]
                found.append((np.full(len(top), ids[at + r]), others[may[top]], cos[top]))
    return tuple(np.concatenate(c) for c in zip(*found))


def from_knn(df: DataFrame, key: str, vector: str, kind: str, k: int = 3, block: int = KNN_BLOCK) -> Graph:
    """The k nearest by cosine, made symmetric. Exact: every block of vectors meets all others, a row a pair of blocks."""
    v = df.select(vid(key, kind).alias("id"), F.transform(vector, lambda x: x.cast("double")).alias("x")).filter("id is not null")
    blocks = max(1, -(-v.count() // block))
    width = v.agg(F.max(F.size("x"))).first()[0] or 1

    def packed(frame: pd.DataFrame) -> pd.DataFrame:
        none = np.full(width, np.nan)
        x = np.stack([none if a is None else np.asarray(a, np.float64) for a in frame["x"]])
        return pd.DataFrame({"block": frame["block"].iloc[:1], "ids": [frame["id"].to_numpy(np.int64).tobytes()], "x": [x.tobytes()]})

    def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, x, b, y in zip(*(batch.column(i) for i in range(4))):
                one = lambda ids, v: (np.frombuffer(v.as_py()).reshape(-1, width), np.frombuffer(ids.as_py(), np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in nearest(*one(a, x), *one(b, y), k)], names=["id", "to", "cos"])

    # vectors are dealt to blocks by their id, so copies of one are in all blocks
    rows = checkpointed(v.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int")).groupBy("block").applyInPandas(packed, "block int, ids binary, x binary"))
    pairs = rows.crossJoin(rows.withColumnsRenamed({"block": "to_block", "ids": "to_ids", "x": "y"}))
    pairs = pairs.repartition(min(blocks * blocks, 4 * partitions_for(pairs)), "block", "to_block").select("ids", "x", "to_ids", "y")
    cos = F.when(~F.isnan("cos"), F.round("cos", 9))
    best = Window.partitionBy("id").orderBy(F.desc("cos"), "to")
    each = pairs.mapInArrow(met, "id long, to long, cos double").withColumn("cos", cos)
    return Graph.of(each.withColumn("r", F.row_number().over(best)).filter(F.col("r") <= k).select("id", "to"))


# ---------------------------------------------------------------- graphs of the workloads

def trade_network(spark: SparkSession, d: str) -> Graph:
    a = load(spark, d, "customer", "c_custkey", "c_nationkey").select(vid("c_custkey", "customer"), vid("c_nationkey", "nation"))
    b = load(spark, d, "supplier", "s_suppkey", "s_nationkey").select(vid("s_suppkey", "supplier"), vid("s_nationkey", "nation"))
    c = load(spark, d, "lineitem", "l_partkey", "l_suppkey", "l_quantity").filter("l_quantity >= 50").select(vid("l_partkey", "part"), vid("l_suppkey", "supplier"))
    return Graph.of(a.union(b).union(c))


def co_ordered_parts(spark: SparkSession, d: str) -> Graph:
    return from_co_occurrence(load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity").filter("l_quantity >= 42"), "l_orderkey", "l_partkey", "part")


def co_shipping_suppliers(spark: SparkSession, d: str) -> Graph:
    n = load(spark, d, "supplier", "s_suppkey").count()
    return from_co_occurrence(load(spark, d, "lineitem", "l_orderkey", "l_suppkey"), "l_orderkey", "l_suppkey", "supplier", top=26 * n // 10)


def geo_forest(spark: SparkSession, d: str) -> Graph:
    a = load(spark, d, "nation", "n_nationkey", "n_regionkey").select(vid("n_nationkey", "nation"), vid("n_regionkey", "region"))
    b = load(spark, d, "customer", "c_custkey", "c_nationkey").select(vid("c_custkey", "customer"), vid("c_nationkey", "nation"))
    c = load(spark, d, "supplier", "s_suppkey", "s_nationkey").select(vid("s_suppkey", "supplier"), vid("s_nationkey", "nation"))
    return Graph.of(a.union(b).union(c))


def order_forest(spark: SparkSession, d: str) -> Graph:
    a = load(spark, d, "customer", "c_custkey", "c_nationkey").select(vid("c_custkey", "customer"), vid("c_nationkey", "nation"))
    return Graph.of(a.union(load(spark, d, "orders", "o_orderkey", "o_custkey").select(vid("o_orderkey", "order"), vid("o_custkey", "customer"))))


def customer_orders(spark: SparkSession, d: str) -> Graph:
    orders = load(spark, d, "orders", "o_orderkey", "o_custkey")
    return Graph.of(orders.select(vid("o_orderkey", "order"), vid("o_custkey", "customer")), load(spark, d, "customer", "c_custkey").select(vid("c_custkey", "customer")))


def shared_line_graph(spark: SparkSession, d: str) -> Graph:
    lines = load(spark, d, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    lines = lines.select("doc_id", F.trim("line").alias("line")).filter(F.char_length("line") >= 20).distinct()
    shared = lines.groupBy("line").agg(F.count("*").alias("n")).filter("n >= 2").drop("n")
    return from_pairs(lines.join(shared, "line"), vid("doc_id", "document"), vid(string_key(F.col("line")), "line"))


def page_links(spark: SparkSession, d: str) -> Graph:
    links = load(spark, d, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))
    return from_pairs(links, vid("page_id", "page"), vid(string_key(F.col("href")), "target"))


def dialogue_paths(spark: SparkSession, d: str) -> Graph:
    turns = load(spark, d, "conversations", "conv_id", "turn")
    return from_sequence(turns, "conv_id", "turn", vid(F.col("conv_id") * 4096 + F.col("turn"), "turn"))


def user_event_type(spark: SparkSession, d: str) -> Graph:
    return from_pairs(load(spark, d, "events", "user_id", "event_type"), vid("user_id", "user"), vid(string_key(F.col("event_type")), "event_type"))


def vector_knn(spark: SparkSession, d: str) -> Graph:
    return from_knn(load(spark, d, "embeddings", "vec_id", "embedding"), "vec_id", "embedding", "vector")


BUILDERS: dict[str, Callable[[SparkSession, str], Graph]] = {f.__name__: f for f in (trade_network, co_ordered_parts, co_shipping_suppliers, geo_forest, order_forest, customer_orders, shared_line_graph, page_links, dialogue_paths, user_event_type, vector_knn)}


def edges_graph(spark: SparkSession, pairs: list[tuple[int, int]], isolated: list[int] = ()) -> Graph:
    """A small graph from a list of pairs, for examples and tests."""
    e = spark.createDataFrame(pairs, "src long, dst long") if pairs else spark.createDataFrame([], "src long, dst long")
    return Graph.of(e, spark.createDataFrame([(x,) for x in isolated], "id long"))
