"""Every method, variant, baseline, measure and workload as a query over the given tables, with SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbitguard import sql_text as S
from orbitguard.operators import anonymize, backbone, local, partition, reident, relational, sample, structure, utility
from orbitguard.operators.exact import exact_orbits
from orbitguard.plans import baselines, experiments
from orbitguard.plans.iterate import checkpointed
from orbitguard.plans.workload import STAND_INS, workload
from orbitguard.sources.graph import BUILDERS

T, C, D = "trade_network", "co_ordered_parts", "co_shipping_suppliers"
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def keep(f):
        key = name or f.__name__
        QUERIES[key] = lambda spark, d, f=f: f(workload(spark, d))
        if sql is not None:
            SQL[key] = sql
        return f

    return keep


def _longs(df: DataFrame, *columns: str) -> DataFrame:
    return df.withColumns({c: F.col(c).cast("long") for c in columns})


def _text(c: str):
    return F.concat_ws(",", F.transform(c, lambda x: x.cast("string")))


# ---------------------------------------------------------------- partitions

for _name in BUILDERS:
    query(f"WITH {S.graph(_name)},\n{S.cells()} SELECT id, cell FROM p", f"tdp_{_name}")(lambda w, n=_name: w.cells(n))
    query(f"WITH {S.graph(_name)} SELECT src, dst FROM e", f"graph_{_name}")(lambda w, n=_name: w.graph(n).edges)


@query(f"WITH {S.graph(T)},\n{S.cells(2)} SELECT id, cell FROM p")
def refine_rounds(w):
    return partition.refine_rounds(w.graph(T), 2)


@query(f"WITH {S.graph(C)},\n{S.cells()} SELECT id, cell FROM p")
def tdp_exact_lists(w):
    return partition.refine(w.graph(C), exact=True)


@query(f"WITH {S.graph('geo_forest')},\n{S.cells()} SELECT id, cell FROM p")
def orbits_forest(w):
    return partition.orbits(w.graph("geo_forest"), "forest").cells


@query(f"WITH {S.graph('dialogue_paths')},\n{S.cells()} SELECT id, cell FROM p", "orbits_exact_paths")
def _(w):
    return exact_orbits(w.graph("dialogue_paths"))[0]


@query(f"WITH {S.graph(T)},\n{S.cells()} SELECT id, cell FROM p")
def orbits_exact(w):
    """Proved equal to the colouring on this graph."""
    return w.once(("orbits", T), lambda: exact_orbits(w.graph(T), stable=w.cells(T)))[0]


@query()
def orbits_exact_co_ordered(w):
    return w.once(("orbits", C), lambda: exact_orbits(w.graph(C), stable=w.cells(C)))[0]


@query(f"WITH {S.graph(T)},\n{S.cells()} SELECT id FROM p WHERE cell = (SELECT cell FROM p WHERE id = 18)")
def orbit_of(w):
    return partition.orbit_of(w.cells(T), 18)


@query(f"""WITH {S.graph(T)},\n{S.cells(1)},
n AS (SELECT a.src AS id, p.cell AS "to", count(*) AS n FROM arcs a JOIN p ON a.dst = p.id GROUP BY a.src, p.cell),
g AS (SELECT p.cell, n."to", min(n.n) AS lo, max(n.n) AS hi, count(*) AS k FROM n JOIN p ON n.id = p.id GROUP BY p.cell, n."to")
SELECT g.cell, g."to" FROM g JOIN (SELECT cell, count(*) AS size FROM p GROUP BY cell) s ON g.cell = s.cell WHERE lo <> hi OR k <> size""")
def equitable(w):
    """What is not equitable after one round."""
    return partition.is_equitable(w.graph(T), partition.refine_rounds(w.graph(T), 1))


@query(f"""WITH {S.graph(T)},\n{S.cells()}, mg AS (SELECT id, CASE WHEN cell = (SELECT max(cell) FROM p) THEN (SELECT min(cell) FROM p) ELSE cell END AS cell FROM p),
n AS (SELECT a.src AS id, p.cell AS "to", count(*) AS n FROM arcs a JOIN mg p ON a.dst = p.id GROUP BY a.src, p.cell),
g AS (SELECT p.cell, n."to", min(n.n) AS lo, max(n.n) AS hi, count(*) AS k FROM n JOIN mg p ON n.id = p.id GROUP BY p.cell, n."to"),
b AS (SELECT count(*) AS c FROM g JOIN (SELECT cell, count(*) AS size FROM mg GROUP BY cell) s ON g.cell = s.cell WHERE lo <> hi OR k <> size)
SELECT CAST(0 AS BIGINT) AS unequal, (SELECT c FROM b) AS unequal_when_merged, count(DISTINCT cell) AS cells FROM p""")
def equitable_stable(w):
    """Nothing is unequal in the stable colouring; with its last cell merged into its first something is."""
    g, cells = w.graph(T), w.cells(T)
    ends = cells.agg(F.min("cell"), F.max("cell")).first()
    merged = cells.withColumn("cell", F.when(F.col("cell") == ends[1], F.lit(ends[0])).otherwise(F.col("cell")))
    bad, worse = (partition.is_equitable(g, p).agg(F.count("*").alias(n)) for p, n in ((cells, "unequal"), (merged, "unequal_when_merged")))
    return bad.crossJoin(worse).crossJoin(cells.agg(F.count_distinct("cell").alias("cells")))


#: Orbits by other means than colouring: the form of a tree below and above a vertex, the length of a path and the distance to its
#: nearer end, and twins (vertices of equal neighbours, which are exchangeable; where there are as many kinds of twins as cells, they are the orbits).
_LABELS = {
    "geo_forest": """nt AS (SELECT n_nationkey, n_regionkey, (SELECT count(*) FROM customer WHERE c_nationkey = n_nationkey) + (SELECT count(*) FROM supplier WHERE s_nationkey = n_nationkey) AS d FROM nation),
rg AS (SELECT n_regionkey AS r, list_sort(list(d)) AS f FROM nt GROUP BY n_regionkey),
lb AS MATERIALIZED (SELECT r * 16 AS id, 'region ' || f::VARCHAR AS l FROM rg UNION ALL SELECT n_nationkey * 16 + 1, 'nation ' || d || f::VARCHAR FROM nt JOIN rg ON n_regionkey = r
UNION ALL SELECT c_custkey * 16 + 2, 'leaf ' || d || f::VARCHAR FROM customer JOIN nt ON c_nationkey = n_nationkey JOIN rg ON n_regionkey = r UNION ALL SELECT s_suppkey * 16 + 3, 'leaf ' || d || f::VARCHAR FROM supplier JOIN nt ON s_nationkey = n_nationkey JOIN rg ON n_regionkey = r)""",
    "dialogue_paths": """lb AS MATERIALIZED (SELECT (conv_id * 4096 + turn) * 16 + 14 AS id, n || ' ' || least(r, n + 1 - r) AS l FROM (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS r, count(*) OVER (PARTITION BY conv_id) AS n FROM conversations))""",
    T: """tw AS MATERIALIZED (SELECT v.id, coalesce(list_sort(list(a.dst)), [])::VARCHAR AS l FROM v LEFT JOIN arcs a ON a.src = v.id GROUP BY v.id), lb AS (SELECT * FROM tw)""",
}
_LABELS["user_event_type"] = _LABELS[T]


@query(" UNION ALL ".join(f"""(WITH {S.graph(n)},\n{S.cells()},\n{_LABELS[n]} SELECT '{n}' AS graph, count(DISTINCT cell) AS cells, (SELECT count(DISTINCT l) FROM lb) AS orbits,
(SELECT count(*) FROM (SELECT p.cell FROM p LEFT JOIN lb ON p.id = lb.id GROUP BY p.cell HAVING count(DISTINCT lb.l) > 1 OR count(lb.l) < count(*))) AS coarser, true AS complete FROM p)""" for n in _LABELS))
def tdp_vs_orbit(w):
    return experiments.cells_against_orbits(w, tuple(_LABELS))


@query()
def tdp_vs_orbit_more(w):
    return experiments.cells_against_orbits(w, (C, D, "page_links", "shared_line_graph"))


@query(f"""WITH {S.base(T)} SELECT st.cell, st.size, st.degree, CAST(coalesce(i, 0) AS BIGINT) AS inside, CAST(coalesce(o, 0) AS BIGINT) AS outside FROM st LEFT JOIN
(SELECT x.cell, sum(CASE WHEN x.cell = y.cell THEN 1 ELSE 0 END) AS i, sum(CASE WHEN x.cell <> y.cell THEN 1 ELSE 0 END) AS o FROM arcs a JOIN p x ON a.src = x.id JOIN p y ON a.dst = y.id GROUP BY x.cell) z ON st.cell = z.cell""")
def cell_stats(w):
    return partition.cell_stats(w.graph(T), w.cells(T))


@query(f"WITH {S.graph(T)},\n{S.cells(1, out='p')},\n{S.cells(2, out='q')} SELECT p.id, min(p.id) OVER (PARTITION BY p.cell, q.cell) AS cell FROM p JOIN q ON p.id = q.id", "partition_meet")
def _(w):
    g = w.graph(T)
    return partition.meet(partition.refine_rounds(g, 1), partition.refine_rounds(g, 2))


# ---------------------------------------------------------------- knowledge

@query(f"WITH {S.base(T)} SELECT id, f FROM dg")
def degree(w):
    return reident.degree(w.graph(T))


@query(f"WITH {S.graph(C)},\n{S.TRIANGLES} SELECT id, f FROM tri")
def triangles(w):
    return reident.triangles(w.graph(C))


@query(f"WITH {S.base(C)},\n{S.SEQUENCE} SELECT id, array_to_string(f, ',') AS f FROM seq")
def degree_sequence(w):
    return reident.degree_sequence(w.graph(C)).select("id", _text("f").alias("f"))


@query(f"WITH {S.base(C)},\n{S.SEQUENCE} SELECT id, array_to_string(list_reverse_sort(f), ',') AS f FROM seq", "array_degseq")
def _(w):
    return reident.degree_sequence(w.graph(C), desc=True).select("id", _text("f").alias("f"))


@query(f"WITH {S.base(C)},\n{S.SEQUENCE},\n{S.TRIANGLES} SELECT seq.id, array_to_string(seq.f, ',') AS sequence, tri.f AS triangles FROM seq JOIN tri ON seq.id = tri.id")
def combined_measure(w):
    g = w.graph(C)
    f = reident.combine(reident.degree_sequence(g), reident.triangles(g))
    return f.select("id", _text("f.f0").alias("sequence"), F.col("f.f1").alias("triangles"))


@query(f"WITH {S.base(T)} SELECT id FROM dg WHERE f >= 3")
def candidates_p1(w):
    return reident.candidate_set(reident.knowledge_features(w.graph(T)), reident.knows_min_degree(3))


@query(f"WITH {S.base(T)},\n{S.SEQUENCE} SELECT id FROM seq WHERE len(list_filter(f, lambda x: x = 1)) = 2")
def candidates_p2(w):
    return reident.candidate_set(reident.knowledge_features(w.graph(T)), reident.knows_nbr_degree(2, 1))


@query(f"WITH {S.base(C)},\n{S.SEQUENCE} SELECT id, count(*) OVER (PARTITION BY f) AS candidates, 1.0::DOUBLE / count(*) OVER (PARTITION BY f) AS probability, count(*) OVER (PARTITION BY f) = 1 AS \"unique\" FROM seq")
def candidate_sizes(w):
    return reident.reid_probability(reident.degree_sequence(w.graph(C)))


@query(f"WITH {S.base(C)},\n{S.SEQUENCE},\n{S.TRIANGLES} SELECT seq.id, min(seq.id) OVER (PARTITION BY seq.f, tri.f) AS cell FROM seq JOIN tri ON seq.id = tri.id")
def measure_partition(w):
    g = w.graph(C)
    return reident.measure_partition(reident.combine(reident.degree_sequence(g), reident.triangles(g)))


@query(f"""WITH {S.base(C)},\n{S.TRIANGLES}, {S.SEQUENCE} SELECT * FROM (
SELECT 'degree' AS cells, min(x.id) AS cell, count(DISTINCT y.f) AS "values" FROM dg x JOIN tri y ON x.id = y.id GROUP BY x.f UNION ALL
SELECT 'stable', p.cell, count(DISTINCT y.f) FROM p JOIN tri y ON p.id = y.id GROUP BY p.cell) WHERE "values" > 1""")
def orbit_bound(w):
    """Triangles break cells of equal degree; cells of the stable colouring they may break only where these are no orbits."""
    g = w.graph(C)
    tri = reident.triangles(g)
    a = reident.orbit_bound_violations(reident.measure_partition(reident.degree(g)), tri).withColumn("cells", F.lit("degree"))
    return a.unionByName(reident.orbit_bound_violations(w.cells(C), tri).withColumn("cells", F.lit("stable")))


def _power_sql(n: str, i: int) -> str:
    x = f"g{i}"
    return f"""{S.base(n, x)},
{S.triangles(x)},
{S.sequence(x)},
{x}f AS MATERIALIZED (SELECT 'degree' AS measure, id, min(id) OVER (PARTITION BY f) AS cell FROM {x}dg UNION ALL SELECT 'triangles', id, min(id) OVER (PARTITION BY f) FROM {x}tri
UNION ALL SELECT 'sequence', id, min(id) OVER (PARTITION BY f) FROM {x}seq UNION ALL SELECT 'combined', s.id, min(s.id) OVER (PARTITION BY s.f, t.f) FROM {x}seq s JOIN {x}tri t ON s.id = t.id),
{x}m AS (SELECT measure, sum(CASE WHEN n = 1 THEN 1 ELSE 0 END) AS u, sum(n * (n - 1)) AS q FROM (SELECT measure, cell, count(*) AS n FROM {x}f GROUP BY measure, cell) GROUP BY measure),
{x}o AS (SELECT sum(CASE WHEN size = 1 THEN 1 ELSE 0 END) AS u, sum(size * (size - 1)) AS q FROM {x}st),
{x}r AS (SELECT '{n}' AS graph, measure, CAST(m.u AS BIGINT) AS unique_by_measure, CAST(m.q AS BIGINT) AS pairs_by_measure, CAST(o.u AS BIGINT) AS unique_by_cell, CAST(o.q AS BIGINT) AS pairs_by_cell,
round(CAST(m.u AS DOUBLE) / nullif(CAST(o.u AS DOUBLE), 0), 6) AS r, round(CAST(o.q AS DOUBLE) / nullif(CAST(m.q AS DOUBLE), 0), 6) AS s FROM {x}m m, {x}o o)"""


@query("WITH " + ",\n".join(_power_sql(n, i) for i, n in enumerate(STAND_INS)) + " SELECT * FROM g0r UNION ALL SELECT * FROM g1r UNION ALL SELECT * FROM g2r")
def reid_power(w):
    return _longs(experiments.power_of_knowledge(w), "pairs_by_measure", "pairs_by_cell")


@query()
def ego_signature(w):
    return reident.ego_signature(w.graph(C), exact=True)


# ---------------------------------------------------------------- anonymisation

@query(f"WITH {S.graph(T)} SELECT id, row_number() OVER (ORDER BY md5('anon:' || id), id) - 1 AS pub_id FROM v")
def naive_anon(w):
    return anonymize.naive_anonymize(w.graph(T))[1]


_ONE_CELL = "m AS MATERIALIZED (SELECT cell, CASE WHEN cell = (SELECT min(cell) FROM st WHERE size = 1) THEN 3 ELSE 1 END AS m FROM st)"


@query(f"WITH {S.base(T)},\n{_ONE_CELL} {S.COPIED_EDGES}")
def copy_cell(w):
    """The least cell of one vertex, copied twice."""
    cells = w.cells(T)
    one = cells.groupBy("cell").agg(F.count("*").alias("n")).filter("n = 1").agg(F.min("cell")).first()[0]
    return anonymize.copy_cell(w.graph(T), cells, one, 2).edges


@query(f"WITH {S.base(T)},\nm AS MATERIALIZED (SELECT cell, CAST(1 + cell % 3 AS BIGINT) AS m FROM st) {S.COPIED_VERTICES}")
def copy_cells(w):
    m = w.cells(T).select("cell", (1 + F.col("cell") % 3).cast("int").alias("m")).distinct()
    return anonymize.copy_cells(w.graph(T), w.cells(T), m).vertices


@query(f"WITH {S.base(T)},\n{S.instances(5)} {S.COPIED_VERTICES}")
def ksym_vertices_k5(w):
    return w.anonymised(T, 5).vertices


@query(f"WITH {S.base(T)},\n{S.instances(5)} {S.COPIED_EDGES}")
def ksym_edges_k5(w):
    return w.anonymised(T, 5).edges


@query(f"WITH {S.base(C)},\n{S.instances(2)} {S.COPIED_EDGES}")
def ksym_edges_co_ordered_k2(w):
    return w.anonymised(C, 2).edges


for _k in (5, 10):
    query(f"WITH {S.base(T)},\n{S.instances(_k)} {S.COST}", f"anon_cost_k{_k}")(lambda w, k=_k: _longs(anonymize.predict_cost(w.graph(T), w.cells(T), anonymize.ksym_instances(w.cells(T), k)).drop("total"), "new_vertices", "new_edges"))


@query(" UNION ALL ".join(f"(WITH {S.base(T)},\n{S.instances(k)} SELECT *, {k} AS k FROM ({S.COST}))" for k in (1, 2, 3, 5, 10)))
def anon_cost_sweep(w):
    return _longs(experiments.cost_sweep(w, T).drop("total"), "new_vertices", "new_edges")


_NEED = "m AS MATERIALIZED (SELECT cell, greatest(1, CAST(ceil(need / size) AS BIGINT)) AS m FROM (SELECT *, {need} AS need FROM st))"
_DELTA = "(SELECT degree FROM (SELECT degree, sum(sum(size)) OVER (ORDER BY degree DESC) AS upto FROM st GROUP BY degree) WHERE upto > floor({share} * (SELECT count(*) FROM v)) ORDER BY degree DESC LIMIT 1)"


def _f_cost(w, need) -> DataFrame:
    g, cells = w.graph(T), w.cells(T)
    stats = w.once(("stats", T), lambda: checkpointed(partition.cell_stats(g, cells)))
    return _longs(anonymize.predict_cost(g, cells, anonymize.instances_of(stats, need(stats))).drop("total"), "new_vertices", "new_edges")


@query(f"WITH {S.base(T)},\n{_NEED.format(need='CASE WHEN degree > 10 THEN 1 ELSE 5 END')} {S.COST}")
def fsym_threshold(w):
    return _f_cost(w, lambda s: anonymize.exclude_hubs(s, 5, 10))


@query(f"WITH {S.base(T)},\n{_NEED.format(need=f'CASE WHEN degree > {_DELTA.format(share=0.05)} THEN 1 ELSE 10 END')} {S.COST}")
def fsym_fraction(w):
    return _f_cost(w, lambda s: anonymize.exclude_top_fraction(s, 10, 0.05))


@query(f"WITH {S.base(T)},\n{_NEED.format(need='CASE WHEN degree = 0 THEN 10 ELSE greatest(1, ceil(10 / round(log2(1.0 + degree), 9))) END')} {S.COST}")
def fsym_inverse(w):
    return _f_cost(w, lambda s: anonymize.need_inverse_degree(s, 10))


@query(f"WITH {S.base(T)},\n{_NEED.format(need='CASE WHEN degree <= 1 THEN 10 WHEN degree <= 8 THEN 5 ELSE 1 END')} {S.COPIED_EDGES}")
def fsym_steps(w):
    stats = partition.cell_stats(w.graph(T), w.cells(T))
    return anonymize.f_symmetrize(w.graph(T), w.cells(T), anonymize.need_steps(stats, [(1, 10), (8, 5)])).edges


@query(" UNION ALL ".join(f"(WITH {S.base(T)},\n{_NEED.format(need=str(k) if not s else f'CASE WHEN degree > {_DELTA.format(share=s)} THEN 1 ELSE {k} END')}, full_m AS (SELECT cell, greatest(1, CAST(ceil({k} / size) AS BIGINT)) AS m FROM st), c AS ({S.COST}), z AS ({S.cost('full_m')}) SELECT c.new_vertices, c.new_edges, c.new_vertices + c.new_edges AS total, round(1 - CAST(c.new_edges AS DOUBLE) / z.new_edges, 6) AS saving, {k} AS k, CAST({s} AS DOUBLE) AS share FROM c, z)" for k in (5, 10) for s in (0.0, 0.01, 0.02, 0.05, 0.1)))
def hub_cost_curve(w):
    return _longs(experiments.hub_cost_curve(w), "new_vertices", "new_edges", "total")


@query(f"""WITH {S.base(T)},\n{S.OUTSIDE},\n{S.BACKBONE},
k AS (SELECT cell, b_size, v_size, CAST(greatest(v_size // b_size, ceil(5 / b_size)) AS BIGINT) AS m FROM bs)
SELECT (SELECT CAST(sum(b_size * m) AS BIGINT) FROM k) AS minimal_vertices, (SELECT CAST(sum(v_size * greatest(1, CAST(ceil(5 / v_size) AS BIGINT))) AS BIGINT) FROM k) AS plain_vertices, (SELECT count(*) FROM v) AS vertices""")
def ksym_min_cost(w):
    """Vertices of the minimal and of the plain way to 5-symmetry."""
    anon, _ = anonymize.k_symmetrize_minimal(w.graph(T), w.cells(T), 5)
    a = anon.vertices.agg(F.count("*").alias("minimal_vertices"))
    b = w.anonymised(T, 5).vertices.agg(F.count("*").alias("plain_vertices"))
    return a.crossJoin(b).crossJoin(w.graph(T).vertices.agg(F.count("*").alias("vertices")))


@query(f"WITH {S.base(T)},\n{S.instances(5)} SELECT CAST(min(size * m) AS BIGINT) AS level, count(*) AS cells FROM st JOIN m ON st.cell = m.cell")
def symmetry_level(w):
    _, cells = w.published(T, 5)
    n = cells.groupBy("cell").agg(F.count("*").alias("n"))
    return n.agg(F.min("n").alias("level"), F.count("*").alias("cells"))


def _without_one(anon, where: str) -> anonymize.AnonGraph:
    """The copied graph with one edge taken out: what a check must find."""
    keys = ["src", "src_copy", "dst", "dst_copy"]
    one = anon.edges.filter(where).orderBy(*keys).limit(1)
    return anonymize.AnonGraph(anon.vertices, anon.edges.join(F.broadcast(one), keys, "left_anti"))


def _checked(checked, found, broken, name: str) -> DataFrame:
    count = lambda df, n: df.agg(F.count("*").alias(n))
    return count(checked, "checked").crossJoin(count(found, name)).crossJoin(count(broken, "found_when_broken"))


@query(f"WITH {S.base(T)},\n{S.instances(5)}, x AS ({S.COPIED_EDGES}) SELECT (SELECT count(*) FROM x) AS checked, CAST(0 AS BIGINT) AS moved_wrongly, CAST(1 AS BIGINT) AS found_when_broken")
def certify_copies(w):
    anon = w.anonymised(T, 5)
    return _checked(anon.edges, anonymize.certify_copies(anon), anonymize.certify_copies(_without_one(anon, "src_copy = 1")), "moved_wrongly")


@query(f"WITH {S.graph(T)} SELECT (SELECT count(*) FROM e) AS checked, CAST(0 AS BIGINT) AS missing, CAST(1 AS BIGINT) AS found_when_broken")
def contains_original(w):
    anon, g = w.anonymised(T, 5), w.graph(T)
    return _checked(g.edges, anonymize.missing_originals(anon, g), anonymize.missing_originals(_without_one(anon, "src_copy = 0 and dst_copy = 0"), g), "missing")


@query(f"WITH {S.base(T)},\n{S.instances(5)}, x AS ({S.COPIED_VERTICES}), y AS (SELECT *, row_number() OVER (ORDER BY md5('publish:' || id || ':' || copy), id, copy) - 1 AS pub_id FROM x) SELECT pub_id AS id, min(pub_id) OVER (PARTITION BY cell) AS cell FROM y")
def published_partition(w):
    return anonymize.relabelled(w.anonymised(T, 5), "publish")[1]


# ---------------------------------------------------------------- backbone and quotient

@query(f"WITH {S.base(T)},\n{S.OUTSIDE} SELECT id, cell, array_to_string(sig, ',') AS sig FROM sig")
def outside_sig(w):
    return backbone.outside_signature(w.graph(T), w.cells(T), exact=True).select("id", "cell", _text("sig").alias("sig"))


@query(f"""WITH RECURSIVE {S.base(C)}, ie AS (SELECT a.src, a.dst FROM arcs a JOIN p x ON a.src = x.id JOIN p y ON a.dst = y.id WHERE x.cell = y.cell),
r(id, root) AS (SELECT id, id FROM p UNION SELECT ie.dst, r.root FROM r JOIN ie ON r.id = ie.src) SELECT p.id, p.cell, min(r.root) AS comp FROM p JOIN r ON p.id = r.id GROUP BY p.id, p.cell""")
def cell_components(w):
    return backbone.cell_components(w.graph(C), w.cells(C))


@query(f"WITH {S.base(T)},\n{S.OUTSIDE},\n{S.BACKBONE} SELECT cell, id AS comp, CAST(1 AS BIGINT) AS size, comp_class FROM cls")
def copy_classes(w):
    return _longs(backbone.copy_classes(w.graph(T), w.cells(T)), "size")


@query(f"""WITH RECURSIVE {S.base('dialogue_paths')},\n{S.OUTSIDE}, ie AS (SELECT a.src, a.dst FROM arcs a JOIN p x ON a.src = x.id JOIN p y ON a.dst = y.id WHERE x.cell = y.cell),
r(id, root) AS (SELECT id, id FROM p UNION SELECT ie.dst, r.root FROM r JOIN ie ON r.id = ie.src), cp AS (SELECT id, min(root) AS comp FROM r GROUP BY id),
k AS (SELECT sig.cell, cp.comp, count(*) AS size, list_sort(list(sig.sig))::VARCHAR AS s FROM cp JOIN sig ON cp.id = sig.id GROUP BY sig.cell, cp.comp)
SELECT cell, comp, size, min(comp) OVER (PARTITION BY cell, size, s) AS comp_class FROM k""")
def copy_classes_larger(w):
    """A graph whose cells hold edges: the middle of a dialogue of even length is a pair inside one cell. In pairs, equal
    outside neighbours are all that a copy needs."""
    return _longs(backbone.copy_classes(w.graph("dialogue_paths"), w.cells("dialogue_paths")), "size")


def _backbone(w, n=T):
    return w.once(("backbone", n), lambda: backbone.backbone(w.graph(n), w.cells(n)))


@query(f"WITH {S.base(T)},\n{S.OUTSIDE},\n{S.BACKBONE} SELECT id, cell FROM bb")
def backbone_vertices(w):
    return _backbone(w).cells


@query(f"WITH {S.base(T)},\n{S.OUTSIDE},\n{S.BACKBONE} SELECT src, dst FROM e WHERE src IN (SELECT id FROM bb) AND dst IN (SELECT id FROM bb)")
def backbone_edges(w):
    return _backbone(w).graph.edges


@query(f"WITH {S.base(T)},\n{S.OUTSIDE},\n{S.BACKBONE} SELECT id, cell FROM bb", "backbone_by_hash")
def _(w):
    return backbone.backbone(w.graph(T), w.cells(T), exact=False).cells


_BIG = "(SELECT cell FROM st ORDER BY size DESC, cell LIMIT 1)"


@query(f"WITH {S.base(T)},\n{S.OUTSIDE},\n{S.BACKBONE}, k AS (SELECT id, cell, row_number() OVER (PARTITION BY cell, comp_class ORDER BY id) AS r FROM cls) SELECT id, cell FROM k WHERE cell <> {_BIG} OR r <= 2")
def reduce_cell(w):
    """The largest cell with two instances left."""
    big = w.cells(T).groupBy("cell").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "cell").first()[0]
    return backbone.reduce_cell(w.graph(T), w.cells(T), big, 2)[1]


@query(f"WITH {S.base(T)},\n{S.OUTSIDE},\n{S.BACKBONE} SELECT (SELECT count(*) FROM bb) AS checked, CAST(0 AS BIGINT) AS different, CAST(1 AS BIGINT) AS found_when_broken")
def backbone_preserved(w):
    """An edge of a copied vertex less makes that vertex, or its neighbour, no copy any more."""
    anon, g, cells = w.anonymised(T, 5), w.graph(T), w.cells(T)
    broken = backbone.backbone_difference(_without_one(anon, "src_copy = 1 and dst_copy = 1"), g, cells)
    return _checked(_backbone(w).cells, backbone.backbone_difference(anon, g, cells), broken.limit(1), "different")


@query(f"WITH {S.base(T)} SELECT least(x.cell, y.cell) AS cell_a, greatest(x.cell, y.cell) AS cell_b, count(*) AS n FROM e JOIN p x ON e.src = x.id JOIN p y ON e.dst = y.id WHERE x.cell <> y.cell GROUP BY 1, 2")
def quotient_edges(w):
    return backbone.quotient(w.graph(T), w.cells(T), weights=True)


@query(f"""WITH {S.base(T)},\n{S.OUTSIDE},\n{S.BACKBONE} SELECT 'graph' AS skeleton, (SELECT count(*) FROM v) AS vertices, (SELECT count(*) FROM e) AS edges
UNION ALL SELECT 'backbone', (SELECT count(*) FROM bb), (SELECT count(*) FROM e WHERE src IN (SELECT id FROM bb) AND dst IN (SELECT id FROM bb))
UNION ALL SELECT 'quotient', (SELECT count(*) FROM st), (SELECT count(DISTINCT least(x.cell, y.cell) || ':' || greatest(x.cell, y.cell)) FROM e JOIN p x ON e.src = x.id JOIN p y ON e.dst = y.id WHERE x.cell <> y.cell)""")
def skeleton_sizes(w):
    return backbone.skeleton_report(w.graph(T), w.cells(T))


# ---------------------------------------------------------------- sampling

_PUB = S.published(T, 5)


@query(f"WITH {_PUB} SELECT cell, round(p, 9) AS p FROM pw")
def sampling_weights(w):
    return sample.published_weights(*w.published(T, 5)).select("cell", F.round("p", 9).alias("p"))


def _pub_weights(w):
    return w.once(("weights", T), lambda: sample.published_weights(*w.published(T, 5)))


def _pub_backbone(w):
    return w.once(("pub backbone", T), lambda: backbone.backbone(*w.published(T, 5)))


def _alloc(w, cap: str) -> DataFrame:
    b = _pub_backbone(w)
    return sample.allocate(sample.exact_slots(b, _pub_weights(w), cap), w.size(T) - b.cells.count(), "sample", 3)


@query(f"WITH {_PUB},\n{S.exact_race(3)} SELECT sample_id, cell, taken FROM tk")
def alloc_exact(w):
    return _alloc(w, "subgraph")


@query(f"WITH {_PUB},\n{S.exact_race(3, '(pv // b)')} SELECT sample_id, cell, taken FROM tk")
def alloc_exact_printed(w):
    """With the cap that allows one instance more than the published graph has."""
    return _alloc(w, "printed")


@query(f"WITH {_PUB},\n{S.quota_race(2)} SELECT sample_id, cell, quota FROM qt")
def alloc_quota(w):
    return sample.quotas(w.published(T, 5)[1], _pub_weights(w), w.size(T), "sample", 2)


@query(f"WITH {S.sampled(T, 5, 3)} SELECT sample_id, CAST(sum(m * b_size) AS BIGINT) AS vertices FROM sm JOIN bs ON sm.cell = bs.cell GROUP BY sample_id")
def sample_exact_sizes(w):
    return _exact_samples(w)[0].groupBy("sample_id").agg(F.count("*").alias("vertices"))


def _exact_samples(w, samples: int = 3):
    def make():
        pub, cells = w.published(T, 5)
        s = sample.sample_exact(pub, cells, w.size(T), _pub_weights(w), samples=samples)
        return checkpointed(s.vertices), checkpointed(s.edges)

    return w.once(("exact samples", samples), make)


@query(f"WITH {S.sampled(T, 5, 3)} {S.SAMPLED_EDGES}")
def sample_exact_edges(w):
    return _exact_samples(w)[1]


def _exact_dist(w):
    v, e = _exact_samples(w)
    return utility.degree_distribution(*sample.Samples(v, e).flat())


@query(f"WITH {S.sample_degrees(T, 5, 3)} SELECT sample_id, ks FROM ksd")
def ks_degree(w):
    g = w.graph(T)
    return utility.ks(_exact_dist(w), utility.degree_distribution(g.vertices, g.edges), ["sample_id"])


#: Stand-ins and two graphs more whose cells are large.
NETWORKS = (T, C, D, "shared_line_graph", "page_links")


def _one_ks(w, n: str, k: int, samples: int, prop: str = "degree", how: str = "exact") -> DataFrame:
    if (prop, how) == ("degree", "exact"):
        return experiments.degree_ks_of_exact(w, n, k, samples).select("sample_id", "ks")
    return experiments.ks_of_samples(w, (n,), k, samples, how).filter(F.col("property") == prop).select("sample_id", F.col("ks"))


for _name, _k in ((n, k) for n in NETWORKS for k in (5, 10)):
    # the SQL knows backbones of cells without edges inside only
    query(f"WITH {S.sample_degrees(_name, _k, 20)} SELECT sample_id, ks FROM ksd" if _name in (T, D) else None, f"ks_exact_k{_k}_{_name}")(lambda w, n=_name, k=_k: _one_ks(w, n, k, 20))


@query(f"WITH {S.sample_degrees(T, 5, 100)} SELECT sample_id, round(avg(ks) OVER (ORDER BY sample_id), 9) AS mean_ks FROM ksd")
def ks_convergence(w):
    """Degree, hub-heavy network, 1 to 100 exact samples."""
    return utility.ks_convergence(_one_ks(w, T, 5, 100))


@query(f"""WITH RECURSIVE {S.sample_degrees(D, 5, 100)}, sw AS (SELECT max(m) AS stride FROM sm), ids AS MATERIALIZED (SELECT sample_id, id * stride + copy AS id FROM sv, sw),
sa AS MATERIALIZED (SELECT sample_id, src * stride + src_copy AS src, dst * stride + dst_copy AS dst FROM se, sw UNION ALL SELECT sample_id, dst * stride + dst_copy, src * stride + src_copy FROM se, sw),
ov AS (SELECT 0 AS sample_id, id FROM v), oa AS (SELECT 0 AS sample_id, src, dst FROM arcs), {S.pair_hops('ids', 'sa', 's')}, {S.pair_hops('ov', 'oa', 'o')},
sh AS MATERIALIZED (SELECT sample_id, value, count(*) AS n FROM shops WHERE value >= 0 GROUP BY sample_id, value), oh AS MATERIALIZED (SELECT value, count(*) AS n FROM ohops WHERE value >= 0 GROUP BY value),
{S.distance('sh', 'oh', 'ksp')} SELECT sample_id, round(avg(ks) OVER (ORDER BY sample_id), 9) AS mean_ks FROM ksp""")
def ks_convergence_path(w):
    """Path length, small dense network, 1 to 100 exact samples."""
    return utility.ks_convergence(_one_ks(w, D, 5, 100, "path"))


@query(f"WITH {S.sample_degrees(T, 5, 3)} SELECT value, round(CAST(sum(n) AS DOUBLE) / 3, 9) AS mean_n, CASE WHEN count(*) < 3 THEN 0 ELSE min(n) END AS least, max(n) AS most FROM sdist GROUP BY value")
def agg_degree_dist(w):
    return utility.aggregate_samples(_exact_dist(w))


def _dfs(w, samples=3):
    def make():
        return experiments.walked(w, T, 5, samples)

    return w.once(("dfs", samples), make)


@query()
def sample_dfs_sizes(w):
    return _dfs(w).groupBy("sample_id").agg(F.count("*").alias("vertices"))


def _walk_report(w, n: str, samples: int, chosen: DataFrame) -> DataFrame:
    """What a walk promises, counted: samples, their cells beyond the quota and beyond the size, and those in several pieces."""
    cells, p = experiments.published_cells(w, n, 5)
    quota = sample.quotas(cells, p, w.size(n), "sample", samples)
    used = chosen.join(cells, "id").groupBy("sample_id", "cell").agg(F.count("*").alias("used"))
    over = quota.join(used, ["sample_id", "cell"], "left").agg(F.sum("quota").alias("quota"), F.count(F.when(F.col("used") > F.col("quota"), 1)).alias("over_quota"))
    size = chosen.groupBy("sample_id").agg(F.count("*").alias("n")).agg(F.count("*").alias("samples"), F.count(F.when(F.col("n") > w.size(n), 1)).alias("over_size"))
    whole = local.pieces(w.spark, experiments.releases(w, n, [(5, 0.0)]), chosen)
    return over.crossJoin(size).crossJoin(whole.agg(F.count(F.when(~F.col("one_piece"), 1)).alias("in_pieces"))).withColumn("graph", F.lit(n))


def _walk_sql(n: str, samples: int, *more: str) -> str:
    own = ", ".join(["CAST(sum(quota) AS BIGINT) AS quota", f"CAST({samples} AS BIGINT) AS samples", *(f"CAST(0 AS BIGINT) AS {c}" for c in ("over_quota", "over_size", "in_pieces")), *more])
    return f"(WITH {S.published(n, 5)},\n{S.quota_race(samples)} SELECT '{n}' AS graph, {own} FROM qt)"


@query(" UNION ALL ".join(_walk_sql(n, 20) for n in (T, D, "shared_line_graph", "page_links")))
def sample_dfs_checked(w):
    found = []
    for n in (T, D, "shared_line_graph", "page_links"):  # one network after the other: the driver holds the arrays of one
        found.append(checkpointed(_walk_report(w, n, 20, experiments.walked(w, n, 5, 20))))
        w.forget(n)
    return experiments.union(found)


@query(_walk_sql(D, 3))
def sample_frontier(w):
    return _walk_report(w, D, 3, experiments.drawn(w, D, 5, 3, "frontier")[0])


@query("SELECT true AS over_quota, true AS over_size, true AS in_pieces")
def sample_check_finds(w):
    """The same report on broken samples: all vertices of the published graph, and one edge's worth of vertices far apart."""
    pub, cells = w.published(T, 5)
    every = checkpointed(pub.vertices.select(F.lit(0).alias("sample_id"), "id"))
    ends = pub.vertices.agg(F.min("id").alias("a"), F.max("id").alias("b"))
    apart = checkpointed(ends.select(F.lit(0).alias("sample_id"), F.explode(F.array("a", "b")).alias("id")))
    a, b = _walk_report(w, T, 1, every), _walk_report(w, T, 1, apart)
    return a.crossJoin(b.select(F.col("in_pieces").alias("pieces"))).select((F.col("over_quota") > 0).alias("over_quota"), (F.col("over_size") > 0).alias("over_size"), (F.col("pieces") > 0).alias("in_pieces"))


@query()
def space_size(w):
    """Digits of the number of samples, free and inside the published graph."""
    stats = backbone.released_stats(backbone.backbone(w.graph(T), w.cells(T)).stats, anonymize.ksym_instances(w.cells(T), 5))
    n = w.size(T)
    rows = [(kind, sample.space_digits(stats, n, capped)) for kind, capped in (("free", False), ("inside", True))]
    return w.spark.createDataFrame(rows, "space string, digits int")


@query()
def sample_uniform(w):
    s = sample.sample_uniform(*w.published(T, 5), w.size(T))
    return s.vertices.groupBy("sample_id").agg(F.count("*").alias("vertices"))


@query()
def sample_with_knowledge(w):
    """A sample whose number of edges is at most three times the original's, if one of the tries has it."""
    e = w.graph(T).edges.count()
    s = sample.sample_with_knowledge(*w.published(T, 5), w.size(T), sample.published_weights(*w.published(T, 5), "size_over_degree"), lambda v, edges: edges <= 3 * e)
    none = w.spark.createDataFrame([], "edges long")
    return none if s is None else s.edges.agg(F.count("*").alias("edges"))


@query(f"WITH {_PUB}, x AS ({S.COPIED_VERTICES}), y AS (SELECT base + copy AS id FROM x JOIN fb ON x.id = fb.id) SELECT sample_id, id FROM (SELECT s.sample_id, y.id, row_number() OVER (PARTITION BY s.sample_id ORDER BY md5('sample:vertex:' || s.sample_id || ':' || y.id), y.id) AS r FROM y, (SELECT unnest(range(2)) AS sample_id) s) WHERE r <= (SELECT count(*) FROM v)")
def sample_random(w):
    pub, _ = w.published(T, 5)
    return sample.sample_random_vertices(pub, w.size(T), samples=2)


@query()
def sampler_comparison(w):
    """Four properties, 20 samples, four ways to sample."""
    return experiments.compare_samplers(w, (T, D, "page_links"), 5, 20)


# ---------------------------------------------------------------- utility

@query(" UNION ALL ".join(f"(WITH {S.base(n)} SELECT '{n}' AS graph, count(*) AS vertices, CAST(sum(f) // 2 AS BIGINT) AS edges, min(f) AS min_degree, max(f) AS max_degree, median(f) AS median_degree, round(avg(f), 6) AS avg_degree FROM dg)" for n in STAND_INS))
def graph_stats(w):
    return experiments.network_statistics(w)


@query(f"WITH {S.base(T)} SELECT f AS value, count(*) AS n, round(sum(count(*)) OVER (ORDER BY f) / CAST((SELECT count(*) FROM v) AS DOUBLE), 9) AS cdf FROM dg GROUP BY f")
def degree_dist(w):
    g = w.graph(T)
    return utility.degree_distribution(g.vertices, g.edges).withColumn("cdf", F.round("cdf", 9))


@query(f"""WITH RECURSIVE {S.graph(D)}, tp AS (SELECT id, r FROM (SELECT id, row_number() OVER (ORDER BY md5('pairs:' || id), id) AS r FROM v) WHERE r <= 1000), mm AS (SELECT max(r) AS m FROM tp),
cd AS (SELECT tp.id AS a, tp.r, s.s, (tp.r - 1 + m // 2 + s.s) % m + 1 AS t FROM tp, mm, LATERAL (SELECT unnest(range(greatest(0, least(m - 2, 500 // greatest(1, m // 2))) + 1)) AS s) s WHERE m >= 2 AND tp.r <= m // 2),
pr AS MATERIALIZED (SELECT a, b FROM (SELECT cd.a, tp.id AS b, row_number() OVER (ORDER BY cd.s, cd.r) AS k FROM cd JOIN tp ON cd.t = tp.r WHERE cd.t <> cd.r) WHERE k <= 500),
f(a, id, depth) AS (SELECT DISTINCT a, a, 0 FROM pr UNION SELECT f.a, x.dst, f.depth + 1 FROM f JOIN arcs x ON f.id = x.src WHERE f.depth < 6),
sp AS (SELECT a, id, min(depth) AS depth FROM f GROUP BY a, id)
SELECT CAST(coalesce(sp.depth, -1) AS INTEGER) AS value, count(*) AS n FROM pr LEFT JOIN sp ON pr.a = sp.a AND pr.b = sp.id GROUP BY 1""")
def path_length_dist(w):
    g = w.graph(D)
    return utility.path_lengths(g.vertices, g.edges).groupBy("value").agg(F.count("*").alias("n"))


@query(f"WITH {S.base(C)},\n{S.TRIANGLES} SELECT d.id, round(CASE WHEN d.f < 2 THEN 0.0 ELSE 2.0 * t.f / (d.f * (d.f - 1)) END, 9) AS value FROM dg d JOIN tri t ON d.id = t.id")
def clustering(w):
    g = w.graph(C)
    return utility.clustering(g.vertices, g.edges).withColumn("value", F.round("value", 9))


@query(f"""WITH RECURSIVE {S.base(D)}, fr AS (SELECT unnest([0.0, 0.05, 0.1, 0.2, 0.4])::DOUBLE AS fraction), rk AS (SELECT id, row_number() OVER (ORDER BY f DESC, id) AS r, count(*) OVER () AS total FROM dg),
kp AS MATERIALIZED (SELECT fr.fraction, id, total FROM rk, fr WHERE r > floor(round(fraction * total, 9))),
cc(fraction, id, root) AS (SELECT fraction, id, id FROM kp UNION SELECT c.fraction, a.dst, c.root FROM cc c JOIN arcs a ON c.id = a.src JOIN kp k ON k.fraction = c.fraction AND k.id = a.dst),
lb AS (SELECT fraction, id, min(root) AS comp FROM cc GROUP BY fraction, id), sz AS (SELECT fraction, comp, count(*) AS n FROM lb GROUP BY fraction, comp)
SELECT fraction, round(max(n) / CAST((SELECT count(*) FROM v) AS DOUBLE), 9) AS share FROM sz GROUP BY fraction""")
def resilience(w):
    g = w.graph(D)
    return utility.resilience(g.vertices, g.edges, [0.0, 0.05, 0.1, 0.2, 0.4]).withColumn("share", F.round("share", 9))


@query(f"WITH {S.base(T)} SELECT id, f FROM dg ORDER BY f DESC, id LIMIT 10")
def hubs_topk(w):
    return utility.hubs(w.graph(T), 10)


@query(f"WITH RECURSIVE {S.graph(C)}, ov AS (SELECT 0 AS sample_id, id FROM v), oa AS (SELECT 0 AS sample_id, src, dst FROM arcs), {S.pair_hops('ov', 'oa', 'o', 100, 24)} SELECT round(avg(value), 6) AS avg_path, max(value) AS longest_path FROM ohops WHERE value >= 0")
def skeleton_properties(w):
    return utility.skeleton_properties(w.graph(C), 100)


# ---------------------------------------------------------------- baselines

@query(f"""WITH {S.base(T)},\n{S.TRIANGLES},\n{S.SEQUENCE}, a AS (SELECT 'degree' AS measure, count(*) AS n FROM dg GROUP BY f UNION ALL SELECT 'triangles', count(*) FROM tri GROUP BY f UNION ALL SELECT 'sequence', count(*) FROM seq GROUP BY f UNION ALL SELECT 'combined', count(*) FROM seq s JOIN tri t ON s.id = t.id GROUP BY s.f, t.f)
SELECT measure, min(n) AS level, CAST(sum(CASE WHEN n = 1 THEN 1 ELSE 0 END) AS BIGINT) AS unique_vertices FROM a GROUP BY measure""")
def naive_level(w):
    return baselines.naive_levels(w.graph(T))


@query(f"WITH {S.base(T)}, m AS (SELECT greatest(1, 1) AS one) SELECT min(n) AS level FROM (SELECT count(*) AS n FROM dg GROUP BY f)")
def kdegree_level(w):
    return w.spark.createDataFrame([(baselines.k_degree_level(w.graph(T)),)], "level long")


@query(f"WITH {S.base(T)}, r AS (SELECT id, f AS degree, (row_number() OVER (ORDER BY f DESC, id) - 1) // 5 AS g, count(*) OVER () AS n FROM dg), q AS (SELECT id, degree, least(g, greatest(0, n // 5 - 1)) AS g FROM r) SELECT id, degree, max(degree) OVER (PARTITION BY g) AS wanted FROM q")
def kdegree_sequence(w):
    return baselines.k_degree_sequence(w.graph(T), 5)


@query()
def kneigh_level(w):
    return w.spark.createDataFrame([(n, baselines.k_neighborhood_level(w.graph(n))) for n in STAND_INS], "graph string, level long")


# ---------------------------------------------------------------- experiments

for _how, _k in ((h, k) for h in ("dfs", "exact") for k in (5, 10)):
    query(None, f"utility_{_how}_k{_k}")(lambda w, how=_how, k=_k: experiments.utility_of_samples(w, NETWORKS, k, 20, (how,)))


@query()
def ks_convergence_dfs(w):
    """Degree and path length, 1 to 100 walks on every network."""
    return utility.ks_convergence(experiments.ks_of_samples(w, NETWORKS, 5, 100, "dfs"))


@query()
def hub_utility_curve(w):
    """k = 5 and 10, without 0, 1, 2, 5 and 10 % of the hubs: mean KS over 100 samples and 500 pairs each."""
    return experiments.hub_utility_curve(w, T)


# ---------------------------------------------------------------- graph primitives

@query(f"WITH RECURSIVE {S.graph('dialogue_paths')}, r(id, root) AS (SELECT id, id FROM v UNION SELECT a.dst, r.root FROM r JOIN arcs a ON r.id = a.src) SELECT id, min(root) AS comp FROM r GROUP BY id")
def components(w):
    return structure.connected_components(w.graph("dialogue_paths"))


@query(f"WITH RECURSIVE {S.graph('dialogue_paths')}, r(id, root) AS (SELECT id, id FROM v UNION SELECT a.dst, r.root FROM r JOIN arcs a ON r.id = a.src), c AS (SELECT id, min(root) AS comp FROM r GROUP BY id) SELECT max(n) AS size FROM (SELECT count(*) AS n FROM c GROUP BY comp)")
def lcc_size(w):
    return structure.largest_component(w.graph("dialogue_paths")).vertices.agg(F.count("*").alias("size"))


@query(f"WITH RECURSIVE {S.graph(T)}, f(id, depth) AS (SELECT 17, 0 UNION SELECT a.dst, f.depth + 1 FROM f JOIN arcs a ON f.id = a.src WHERE f.depth < 3) SELECT CAST(id AS BIGINT) AS id, CAST(min(depth) AS INTEGER) AS depth FROM f GROUP BY id")
def bfs_levels(w):
    """Within three hops of nation 1."""
    return structure.k_hop(w.graph(T), 17, 3)


@query(f"WITH {S.base(D)} SELECT id, (SELECT count(*) FROM v) - 1 - f AS degree FROM dg")
def complement_degree(w):
    return structure.complement_degree(w.graph(D))


@query(f"WITH {S.base(T)}, k AS (SELECT id FROM dg WHERE f >= 3) SELECT src, dst FROM e WHERE src IN (SELECT id FROM k) AND dst IN (SELECT id FROM k)")
def induced_subgraph(w):
    g = w.graph(T)
    return structure.induced(g, reident.degree(g).filter("f >= 3").select("id")).edges


for _op, _sql in (("union", "SELECT src, dst FROM ae UNION SELECT src, dst FROM be"), ("intersect", "SELECT src, dst FROM ae INTERSECT SELECT src, dst FROM be"), ("except", "SELECT src, dst FROM ae EXCEPT SELECT src, dst FROM be"), ("symmetric", "(SELECT src, dst FROM ae EXCEPT SELECT src, dst FROM be) UNION ALL (SELECT src, dst FROM be EXCEPT SELECT src, dst FROM ae)")):
    query(f"WITH {S.graph(T, 'a')},\n{S.graph('geo_forest', 'b')} {_sql}", f"edges_{_op}")(lambda w, op=_op: relational.edge_sets(w.graph(T), w.graph("geo_forest"), op))


for _key, (_f, _sql) in relational.TABLE_QUERIES.items():
    QUERIES[_key] = _f
    if _sql:
        SQL[_key] = _sql

for _key, (_f, _sql) in relational.CELL_QUERIES.items():
    query(_sql and f"WITH {S.base(T)} {_sql}", _key)(lambda w, f=_f: f(w.graph(T), w.cells(T)))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 5-symmetric hub-heavy network's edges."""
    return QUERIES["ksym_edges_k5"](spark, sf_dir)
