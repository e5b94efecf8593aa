"""SQL of graphs and of the stable colouring, for a second engine that checks the results."""

from __future__ import annotations

_EDGE = "SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM ({pairs}) WHERE a <> b"
_MD5 = "CAST('0x' || substr(md5({x}), 1, 12) AS BIGINT)"

_CUST = "SELECT c_custkey * 16 + 2 AS a, CAST(c_nationkey AS BIGINT) * 16 + 1 AS b FROM customer"
_SUPP = "SELECT s_suppkey * 16 + 3 AS a, CAST(s_nationkey AS BIGINT) * 16 + 1 AS b FROM supplier"
_LINES = "SELECT DISTINCT doc_id, trim(line, ' ') AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line, ' ')) >= 20"

PAIRS = {
    "trade_network": f"{_CUST} UNION ALL {_SUPP} UNION ALL SELECT l_partkey * 16 + 4, l_suppkey * 16 + 3 FROM lineitem WHERE l_quantity >= 50",
    "co_ordered_parts": "SELECT x.p AS a, y.p AS b FROM (SELECT DISTINCT l_orderkey AS o, l_partkey * 16 + 4 AS p FROM lineitem WHERE l_quantity >= 42) x JOIN (SELECT DISTINCT l_orderkey AS o, l_partkey * 16 + 4 AS p FROM lineitem WHERE l_quantity >= 42) y ON x.o = y.o AND x.p < y.p",
    "co_shipping_suppliers": "SELECT a, b FROM (SELECT x.s AS a, y.s AS b, row_number() OVER (ORDER BY count(*) DESC, x.s, y.s) AS r FROM (SELECT DISTINCT l_orderkey AS o, l_suppkey * 16 + 3 AS s FROM lineitem) x JOIN (SELECT DISTINCT l_orderkey AS o, l_suppkey * 16 + 3 AS s FROM lineitem) y ON x.o = y.o AND x.s < y.s GROUP BY x.s, y.s) WHERE r <= (SELECT 26 * count(*) // 10 FROM supplier)",
    "geo_forest": f"SELECT CAST(n_nationkey AS BIGINT) * 16 + 1 AS a, CAST(n_regionkey AS BIGINT) * 16 AS b FROM nation UNION ALL {_CUST} UNION ALL {_SUPP}",
    "order_forest": f"{_CUST} UNION ALL SELECT o_orderkey * 16 + 5, o_custkey * 16 + 2 FROM orders",
    "customer_orders": "SELECT o_orderkey * 16 + 5 AS a, o_custkey * 16 + 2 AS b FROM orders",
    "shared_line_graph": f"SELECT doc_id * 16 + 8 AS a, {_MD5.format(x='line')} * 16 + 9 AS b FROM ({_LINES}) JOIN (SELECT line FROM ({_LINES}) GROUP BY line HAVING count(*) >= 2) USING (line)",
    "page_links": f"SELECT page_id * 16 + 10 AS a, {_MD5.format(x='href')} * 16 + 11 AS b FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)",
    "dialogue_paths": "SELECT (conv_id * 4096 + turn) * 16 + 14 AS a, lead((conv_id * 4096 + turn) * 16 + 14) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations",
    "user_event_type": f"SELECT user_id * 16 + 7 AS a, {_MD5.format(x='event_type')} * 16 + 12 AS b FROM events",
    "vector_knn": "SELECT a, b FROM (SELECT x.vec_id * 16 + 13 AS a, y.vec_id * 16 + 13 AS b, row_number() OVER (PARTITION BY x.vec_id ORDER BY round(list_dot_product(x.v, y.v) / (sqrt(list_dot_product(x.v, x.v)) * sqrt(list_dot_product(y.v, y.v))), 9) DESC, y.vec_id) AS r FROM (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings) x JOIN (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings) y ON x.vec_id <> y.vec_id) WHERE r <= 3",
}
#: Vertices that need not have an edge.
_ALONE = {
    "customer_orders": " UNION SELECT c_custkey * 16 + 2 FROM customer",
    "dialogue_paths": " UNION SELECT (conv_id * 4096 + turn) * 16 + 14 FROM conversations",
}
#: More than any of the graphs needs; further rounds change nothing.
ROUNDS = 9


def graph(name: str, prefix: str = "") -> str:
    """Common table expressions e, v and arcs."""
    x = prefix
    return f"""{x}e AS MATERIALIZED ({_EDGE.format(pairs=PAIRS[name])}),
{x}v AS MATERIALIZED (SELECT src AS id FROM {x}e UNION SELECT dst FROM {x}e{_ALONE.get(name, '')}),
{x}arcs AS MATERIALIZED (SELECT src, dst FROM {x}e UNION ALL SELECT dst, src FROM {x}e)"""


def cells(rounds: int = ROUNDS, prefix: str = "", out: str = "p") -> str:
    """The colouring after some rounds, from arcs and v: out(id, cell)."""
    x = prefix
    parts = [f"{x}{out}c0 AS (SELECT id, CAST(0 AS BIGINT) AS c FROM {x}v)"]
    for t in range(1, rounds + 1):
        parts.append(f"{x}{out}s{t} AS MATERIALIZED (SELECT a.src AS id, list_sort(list(k.c)) AS s FROM {x}arcs a JOIN {x}{out}c{t - 1} k ON a.dst = k.id GROUP BY a.src)")
        parts.append(f"{x}{out}c{t} AS MATERIALIZED (SELECT k.id, dense_rank() OVER (ORDER BY k.c, coalesce(s.s, [])) AS c FROM {x}{out}c{t - 1} k LEFT JOIN {x}{out}s{t} s ON k.id = s.id)")
    parts.append(f"{x}{out} AS MATERIALIZED (SELECT id, min(id) OVER (PARTITION BY c) AS cell FROM {x}{out}c{rounds})")
    return ",\n".join(parts)


def stats(prefix: str = "") -> str:
    """st(cell, size, degree) from p and arcs."""
    x = prefix
    return f"""{x}dg AS MATERIALIZED (SELECT v.id, count(a.src) AS f FROM {x}v v LEFT JOIN {x}arcs a ON a.src = v.id GROUP BY v.id),
{x}st AS MATERIALIZED (SELECT p.cell, count(*) AS size, CAST(max(d.f) AS BIGINT) AS degree FROM {x}p p JOIN {x}dg d ON p.id = d.id GROUP BY p.cell)"""


def base(name: str, prefix: str = "") -> str:
    return f"{graph(name, prefix)},\n{cells(prefix=prefix)},\n{stats(prefix)}"


def instances(k: int) -> str:
    """m(cell, m) for the constant requirement."""
    return f"m AS MATERIALIZED (SELECT cell, greatest(1, CAST(ceil({k} / size) AS BIGINT)) AS m FROM st)"


COPIED_VERTICES = "SELECT p.id, CAST(c.copy AS INTEGER) AS copy, p.cell FROM p JOIN m ON p.cell = m.cell, LATERAL (SELECT unnest(range(m.m)) AS copy) c"

COPIED_EDGES = """SELECT e.src, CAST(s.copy AS INTEGER) AS src_copy, e.dst, CAST(d.copy AS INTEGER) AS dst_copy
FROM e JOIN p ps ON e.src = ps.id JOIN p pd ON e.dst = pd.id JOIN m ms ON ms.cell = ps.cell JOIN m md ON md.cell = pd.cell,
LATERAL (SELECT unnest(range(ms.m)) AS copy) s, LATERAL (SELECT unnest(range(md.m)) AS copy) d
WHERE ps.cell <> pd.cell OR s.copy = d.copy"""

def cost(m: str = "m") -> str:
    """New vertices and edges from a table of instances."""
    return f"""SELECT CAST((SELECT sum(m.m - 1) FROM p JOIN {m} m ON p.cell = m.cell) AS BIGINT) AS new_vertices,
CAST((SELECT sum(CASE WHEN ps.cell = pd.cell THEN ms.m ELSE ms.m * md.m END - 1) FROM e JOIN p ps ON e.src = ps.id JOIN p pd ON e.dst = pd.id JOIN {m} ms ON ms.cell = ps.cell JOIN {m} md ON md.cell = pd.cell) AS BIGINT) AS new_edges"""


COST = cost()

#: sig(id, cell, sig): neighbours outside the cell.
OUTSIDE = """sig AS MATERIALIZED (SELECT p.id, p.cell, coalesce(o.sig, []) AS sig FROM p LEFT JOIN (SELECT a.src AS id, list_sort(list(a.dst)) AS sig FROM arcs a JOIN p ps ON a.src = ps.id JOIN p pd ON a.dst = pd.id WHERE ps.cell <> pd.cell GROUP BY a.src) o ON p.id = o.id)"""

#: bb(cell, comp_class, id): for graphs without edges inside cells.
BACKBONE = """cls AS MATERIALIZED (SELECT id, cell, min(id) OVER (PARTITION BY cell, sig) AS comp_class FROM sig),
bb AS MATERIALIZED (SELECT id, cell FROM cls WHERE id = comp_class),
bs AS MATERIALIZED (SELECT p.cell, count(*) AS v_size, (SELECT count(*) FROM bb WHERE bb.cell = p.cell) AS b_size FROM p GROUP BY p.cell)"""

def triangles(x: str = "") -> str:
    return f"{x}tri AS MATERIALIZED (SELECT v.id, coalesce(t.f, 0) AS f FROM {x}v v LEFT JOIN (SELECT id, count(*) AS f FROM (SELECT unnest([a.src, a.dst, b.dst]) AS id FROM {x}e a JOIN {x}e b ON a.dst = b.src JOIN {x}e c ON c.src = a.src AND c.dst = b.dst) GROUP BY id) t ON v.id = t.id)"


def sequence(x: str = "") -> str:
    return f"{x}seq AS MATERIALIZED (SELECT v.id, coalesce(s.f, []) AS f FROM {x}v v LEFT JOIN (SELECT a.src AS id, list_sort(list(d.f)) AS f FROM {x}arcs a JOIN {x}dg d ON a.dst = d.id GROUP BY a.src) s ON v.id = s.id)"


TRIANGLES, SEQUENCE = triangles(), sequence()


def uniform(seed: str, *parts: str) -> str:
    return f"CAST('0x' || substr(md5('{seed}:' || {' || chr(58) || '.join(parts)}), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE"


def published(name: str, k: int) -> str:
    """From the original's tables: fb(id, cell, base), the dense number of each vertex's copy 0, and pw, the published graph's cells under
    their flat names (cell; size pv, degree pd, backbone cell b, weight p; ocell is the original's name)."""
    return f"""{base(name)},\n{OUTSIDE},\n{BACKBONE},\n{instances(k)},
fb AS MATERIALIZED (SELECT p.id, p.cell, CAST(coalesce(sum(m.m) OVER (ORDER BY p.id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS base FROM p JOIN m ON p.cell = m.cell),
fc AS MATERIALIZED (SELECT cell, min(base) AS name FROM fb GROUP BY cell),
pd AS MATERIALIZED (SELECT x.cell, CAST(max(d) AS BIGINT) AS pd FROM (SELECT a.src, sum(CASE WHEN px.cell = py.cell THEN 1 ELSE my.m END) AS d FROM arcs a JOIN p px ON a.src = px.id JOIN p py ON a.dst = py.id JOIN m my ON my.cell = py.cell GROUP BY a.src) q JOIN p x ON q.src = x.id GROUP BY x.cell),
pub AS MATERIALIZED (SELECT fc.name AS cell, st.cell AS ocell, st.size * m.m AS pv, pd.pd, bs.b_size AS b FROM st JOIN m ON st.cell = m.cell JOIN pd ON st.cell = pd.cell JOIN bs ON st.cell = bs.cell JOIN fc ON fc.cell = st.cell),
pw AS MATERIALIZED (SELECT *, (1.0::DOUBLE / greatest(pd, 1)) / (SELECT sum(1.0::DOUBLE / greatest(pd, 1) ORDER BY cell) FROM pub) AS p FROM pub)"""


def race(cap: str, unit: str, n: str, samples: int) -> str:
    """tk(sample_id, cell, taken) from pw."""
    return f"""sl AS (SELECT pw.*, s.sample_id, g.slot FROM pw, (SELECT unnest(range({samples})) AS sample_id) s, LATERAL (SELECT unnest(range(1, {cap} + 1)) AS slot) g),
ar AS (SELECT *, sum(-ln(1.0::DOUBLE - {uniform('sample', 'sample_id', 'cell', 'slot')}) / p) OVER (PARTITION BY sample_id, cell ORDER BY slot) AS arrival FROM sl),
tk AS MATERIALIZED (SELECT sample_id, cell, count(*) AS taken FROM (SELECT *, coalesce(sum({unit}) OVER (PARTITION BY sample_id ORDER BY arrival, cell, slot ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM ar) WHERE before < {n} GROUP BY sample_id, cell)"""


def exact_race(samples: int, cap: str = "(pv // b - 1)") -> str:
    return race(cap, "b", "(SELECT count(*) FROM v) - (SELECT count(*) FROM bb)", samples)


def quota_race(samples: int) -> str:
    """qt(sample_id, cell, quota) of the walks."""
    return f"""{race('(pv - 1)', '1', '(SELECT count(*) FROM v) - (SELECT count(*) FROM st)', samples)},
qt AS MATERIALIZED (SELECT s.sample_id, pub.cell, CAST(1 + coalesce(taken, 0) AS INTEGER) AS quota FROM pub CROSS JOIN (SELECT unnest(range({samples})) AS sample_id) s LEFT JOIN tk ON tk.sample_id = s.sample_id AND tk.cell = pub.cell)"""


def sampled(name: str, k: int, samples: int) -> str:
    """sm(cell, sample_id, m): instances of the original's cells in exact samples."""
    return f"""{published(name, k)},\n{exact_race(samples)},
sm AS MATERIALIZED (SELECT pub.ocell AS cell, s.sample_id, 1 + coalesce(taken, 0) AS m FROM pub CROSS JOIN (SELECT unnest(range({samples})) AS sample_id) s LEFT JOIN tk ON tk.sample_id = s.sample_id AND tk.cell = pub.cell)"""


SAMPLED_EDGES = """SELECT sx.sample_id, x.base AS src, CAST(s.copy AS INTEGER) AS src_copy, y.base AS dst, CAST(d.copy AS INTEGER) AS dst_copy
FROM e JOIN fb x ON e.src = x.id JOIN fb y ON e.dst = y.id JOIN sm sx ON sx.cell = x.cell JOIN sm sy ON sy.cell = y.cell AND sy.sample_id = sx.sample_id,
LATERAL (SELECT unnest(range(sx.m)) AS copy) s, LATERAL (SELECT unnest(range(sy.m)) AS copy) d WHERE (x.cell <> y.cell OR s.copy = d.copy) AND e.src IN (SELECT id FROM bb) AND e.dst IN (SELECT id FROM bb)"""


def sample_degrees(name: str, k: int, samples: int) -> str:
    """se, sv, sdist (degree distributions of the samples), od (of the original) and ksd(sample_id, ks)."""
    return f"""{sampled(name, k, samples)}, se AS MATERIALIZED ({SAMPLED_EDGES}),
sv AS MATERIALIZED (SELECT sm.sample_id, fb.base AS id, c.copy FROM bb JOIN fb ON bb.id = fb.id JOIN sm ON bb.cell = sm.cell, LATERAL (SELECT unnest(range(sm.m)) AS copy) c),
sd AS MATERIALIZED (SELECT sv.sample_id, count(x.src) AS f FROM sv LEFT JOIN (SELECT sample_id, src, src_copy FROM se UNION ALL SELECT sample_id, dst, dst_copy FROM se) x ON x.sample_id = sv.sample_id AND x.src = sv.id AND x.src_copy = sv.copy GROUP BY sv.sample_id, sv.id, sv.copy),
sdist AS MATERIALIZED (SELECT sample_id, f AS value, count(*) AS n FROM sd GROUP BY sample_id, f), od AS MATERIALIZED (SELECT f AS value, count(*) AS n FROM dg GROUP BY f),
{distance('sdist', 'od', 'ksd')}"""


def distance(mine: str, own: str, out: str) -> str:
    """out(sample_id, ks) between mine(sample_id, value, n) and own(value, n)."""
    return f"""{out}k AS (SELECT i.sample_id, z.value, coalesce(a.n, 0) AS sn, coalesce(o.n, 0) AS "on" FROM (SELECT DISTINCT sample_id FROM {mine}) i CROSS JOIN (SELECT value FROM {mine} UNION SELECT value FROM {own}) z LEFT JOIN {mine} a ON a.sample_id = i.sample_id AND a.value = z.value LEFT JOIN {own} o ON o.value = z.value),
{out} AS MATERIALIZED (SELECT sample_id, round(max(abs(g)), 9) AS ks FROM (SELECT sample_id, sum(sn) OVER w / CAST(sum(sn) OVER (PARTITION BY sample_id) AS DOUBLE) - sum("on") OVER w / CAST(sum("on") OVER (PARTITION BY sample_id) AS DOUBLE) AS g FROM {out}k WINDOW w AS (PARTITION BY sample_id ORDER BY value)) GROUP BY sample_id)"""


def pair_hops(vertices: str, arcs: str, x: str, pairs: int = 500, depth: int = 8) -> str:
    """{x}hops(sample_id, value): hops between the sampled pairs of each graph of vertices(sample_id, id) and arcs(sample_id, src, dst); -1: none."""
    return f"""{x}tp AS MATERIALIZED (SELECT * FROM (SELECT sample_id, id, row_number() OVER (PARTITION BY sample_id ORDER BY md5('pairs:' || id), id) AS r FROM {vertices}) WHERE r <= {2 * pairs}),
{x}mm AS (SELECT sample_id, max(r) AS m FROM {x}tp GROUP BY sample_id),
{x}cd AS (SELECT t.sample_id, t.id AS a, t.r, s.s, (t.r - 1 + m // 2 + s.s) % m + 1 AS t FROM {x}tp t JOIN {x}mm mm ON t.sample_id = mm.sample_id, LATERAL (SELECT unnest(range(greatest(0, least(m - 2, {pairs} // greatest(1, m // 2))) + 1)) AS s) s WHERE m >= 2 AND t.r <= m // 2),
{x}pr AS MATERIALIZED (SELECT sample_id, a, b FROM (SELECT c.sample_id, c.a, t.id AS b, row_number() OVER (PARTITION BY c.sample_id ORDER BY c.s, c.r) AS k FROM {x}cd c JOIN {x}tp t ON c.sample_id = t.sample_id AND c.t = t.r WHERE c.t <> c.r) WHERE k <= {pairs}),
{x}f(sample_id, a, id, depth) AS (SELECT DISTINCT sample_id, a, a, 0 FROM {x}pr UNION SELECT f.sample_id, f.a, x.dst, f.depth + 1 FROM {x}f f JOIN {arcs} x ON f.sample_id = x.sample_id AND f.id = x.src WHERE f.depth < {depth}),
{x}sp AS MATERIALIZED (SELECT sample_id, a, id, min(depth) AS depth FROM {x}f GROUP BY sample_id, a, id),
{x}hops AS MATERIALIZED (SELECT pr.sample_id, pr.a, pr.b, CAST(coalesce(sp.depth, -1) AS INTEGER) AS value FROM {x}pr pr LEFT JOIN {x}sp sp ON pr.sample_id = sp.sample_id AND pr.a = sp.a AND pr.b = sp.id)"""
