"""Readers and writers: edge lists, published graphs, bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbitguard.sources.graph import Graph


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", src: str = "src", dst: str = "dst", **options) -> Graph:
    """A graph from csv, tsv, json, orc, parquet or text (two numbers a line, white space between)."""
    schema = f"`{src}` long, `{dst}` long"
    if fmt == "text":
        part = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).filter(~F.trim("value").startswith("#")).select(F.try_element_at(part, F.lit(1)).try_cast("long").alias(src), F.try_element_at(part, F.lit(2)).try_cast("long").alias(dst))
    elif fmt in ("csv", "tsv"):
        rows = spark.read.schema(schema).options(**({"sep": "\t"} if fmt == "tsv" else {}), **({"header": "true"} | options)).csv(path)
    elif fmt in ("json", "orc", "parquet"):
        rows = spark.read.schema(schema).options(**options).format(fmt).load(path)
    else:
        raise ValueError(f"unknown format {fmt}")
    return Graph.of(rows.select(src, dst))


def write_edges(g: Graph, path: str, fmt: str = "parquet") -> None:
    writer = g.edges.write.mode("overwrite")
    if fmt in ("csv", "tsv"):
        writer.options(header="true", sep="\t" if fmt == "tsv" else ",").csv(path)
    else:
        writer.format(fmt).save(path)


def write_published(path: str, g: Graph, partition: DataFrame, n: int) -> None:
    """What is made public: the graph, its partition and the number of the original's vertices."""
    g.edges.write.mode("overwrite").parquet(f"{path}/edges")
    partition.select("id", "cell").write.mode("overwrite").parquet(f"{path}/partition")
    g.edges.sparkSession.createDataFrame([(n,)], "n long").write.mode("overwrite").json(f"{path}/meta")


def read_published(spark: SparkSession, path: str) -> tuple[Graph, DataFrame, int]:
    p = spark.read.parquet(f"{path}/partition")
    return Graph(p.select("id"), spark.read.parquet(f"{path}/edges")), p, spark.read.schema("n long").json(f"{path}/meta").first()[0]


def save_bucketed(g: Graph, name: str, buckets: int) -> None:
    """Arcs bucketed by src: joins of an iteration on src then need no exchange on this side."""
    g.arcs.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(name)
