import numpy as np
from orbitguard.functions.sql import register_functions
from orbitguard.operators.relational import asof
from orbitguard.plans.iterate import shared_folder
from orbitguard.sources.graph import from_knn, Graph, edges_graph
from orbitguard.sources.io import read_edges, read_published, save_bucketed, write_edges
from orbitguard.streaming import graphs


def test_formats(spark):
    g = edges_graph(spark, [(1, 2), (2, 3)])
    for fmt in ("parquet", "csv", "tsv", "json", "orc"):
        path = shared_folder(spark, fmt)
        write_edges(g, path, fmt)
        assert sorted(read_edges(spark, path, fmt).edges.collect()) == [(1, 2), (2, 3)]
    path = shared_folder(spark, "text")
    spark.createDataFrame([("# comment",), ("3 1",), ("1  3",), ("2\t2",), ("x y",)], "value string").write.text(path)
    assert read_edges(spark, path, "text").edges.collect() == [(1, 3)]


def test_canonical_form(spark):
    rows = spark.createDataFrame([(2, 1), (1, 2), (3, 3), (None, 4)], "a long, b long")
    g = Graph.of(rows, spark.createDataFrame([(9,), (None,)], "id long"))
    assert g.edges.collect() == [(1, 2)] and sorted(r.id for r in g.vertices.collect()) == [1, 2, 9]


def test_sql_surface(spark):
    register_functions(spark)
    assert spark.sql("SELECT copies_needed(2, 5) AS x").first().x == 3
    assert 0 <= spark.sql("SELECT uniform01('s', '1') AS u").first().u < 1
    assert [tuple(r) for r in spark.sql("SELECT * FROM expand_copies(7, 2)").collect()] == [(7, 0), (7, 1)]
    edges_graph(spark, [(1, 2)]).register("net")
    assert spark.sql("SELECT count(*) AS n FROM net_arcs").first().n == 2
    save_bucketed(edges_graph(spark, [(1, 2), (2, 3)]), "net_bucketed", 2)
    assert spark.table("net_bucketed").count() == 4


def test_asof(spark):
    left = spark.createDataFrame([(1, 5, "a"), (1, 1, "b"), (2, 9, "c")], "k long, t long, x string")
    right = spark.createDataFrame([(1, 2, 10), (1, 5, 11), (2, 10, 12)], "k long, t long, v long")
    assert {r.x: r.v for r in asof(left, right, "k", "t", "v").collect()} == {"a": 11, "b": None, "c": None}


def test_streams(spark, sf):
    path = shared_folder(spark, "events")
    spark.read.parquet(f"{sf}/events.parquet").repartition(3).write.parquet(path)
    events = graphs.event_stream(spark, path, files_per_trigger=3)
    out = shared_folder(spark, "windows")
    edges = graphs.windowed_edges(graphs.as_edges(events), "6 hours", late="0 seconds")
    q = edges.writeStream.outputMode("append").foreachBatch(graphs.publish_windows(out, 3)).option("checkpointLocation", shared_folder(spark, "state")).trigger(availableNow=True).start()
    q.awaitTermination()
    folders = [r[0] for r in spark.read.text(f"{out}/*/meta").select("_metadata.file_path").collect()]
    assert folders
    _, cells, n = read_published(spark, folders[0].rsplit("/meta", 1)[0])
    assert cells.groupBy("cell").count().agg({"count": "min"}).first()[0] >= 3
    q = graphs.running_degree(graphs.as_edges(graphs.event_stream(spark, path, 1))).writeStream.outputMode("update").format("memory").queryName("degrees").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r.src: r.d for r in spark.sql("SELECT src, max(degree) AS d FROM degrees GROUP BY src").collect()}
    want = {r.src: r.d for r in graphs.as_edges(spark.read.parquet(path)).selectExpr("src", "dst").distinct().groupBy("src").count().withColumnRenamed("count", "d").collect()}
    assert got == want


def test_nearest_neighbours_by_blocks(spark):
    """Blocks of any size give what all pairs in order give; copies tie and go by id."""
    rng = np.random.default_rng(3)
    x = rng.integers(-3, 4, (60, 4)).astype(float) + 0.5
    x[20:40] = x[0]  # copies
    rows = [(i, [float(c) for c in x[i]]) for i in range(60)]
    want = set()
    for i, a in rows:
        cos = lambda b: round(sum(p * q for p, q in zip(a, b)) / (sum(p * p for p in a) ** 0.5 * sum(q * q for q in b) ** 0.5), 9)  # noqa: B023, E731
        near = sorted((-cos(b), j) for j, b in rows if j != i)[:3]
        want |= {(min(i, j) * 16 + 13, max(i, j) * 16 + 13) for _, j in near}
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    for block in (7, 4096):
        assert {tuple(r) for r in from_knn(df, "vec_id", "embedding", "vector", block=block).edges.collect()} == want
