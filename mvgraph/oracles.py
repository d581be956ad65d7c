"""DuckDB SQL that gives the same rows as the registered queries, from the tables alone."""

from __future__ import annotations

from mvgraph.functions.sketch import PHI, portable_bit_sql

NEXT = "next_e AS (SELECT src, dst, count(*)::DOUBLE AS weight FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL GROUP BY ALL)"
WEB = "web_e AS (SELECT DISTINCT page_id, target FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages))"
SITE = "site_e AS (SELECT DISTINCT host, target FROM (SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages))"
SITE_SYM = SITE + ", sym AS (SELECT 'h:' || host AS a, 't:' || target AS b FROM site_e UNION SELECT 't:' || target, 'h:' || host FROM site_e)"
LINES = "ln AS (SELECT DISTINCT doc_id, trim(l) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(trim(l)) >= 20)"
COPY = LINES + ", held AS (SELECT line, min(doc_id) AS src FROM ln GROUP BY line HAVING count(*) >= 2), copy_e AS (SELECT DISTINCT src, doc_id AS dst FROM ln JOIN held USING (line) WHERE doc_id > src)"
COPY_SYM = COPY + ", sym AS (SELECT src AS a, dst AS b FROM copy_e UNION SELECT dst, src FROM copy_e)"
CONV_SYM = "turns AS (SELECT conv_id * 100 + turn AS id, lead(conv_id * 100 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations), sym AS (SELECT id AS a, nxt AS b FROM turns WHERE nxt IS NOT NULL UNION SELECT nxt, id FROM turns WHERE nxt IS NOT NULL)"
LABEL = "label_e AS (SELECT a.vec_id AS src, b.vec_id AS dst FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id < b.vec_id)"
SIM = "sim_e AS (SELECT a.vec_id AS src, b.vec_id AS dst, list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))) AS cosine FROM (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings) a JOIN (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings) b ON a.vec_id < b.vec_id)"
TRADE = "trade_e AS (SELECT l_partkey AS \"left\", l_suppkey AS \"right\", sum(l_quantity) AS weight FROM lineitem GROUP BY ALL)"
FK = "fk_e AS (SELECT o_orderkey * 2 + 1 AS src, o_custkey * 2 AS dst, 1.0::DOUBLE AS weight FROM orders), fk_n AS (SELECT src AS id FROM fk_e UNION SELECT dst FROM fk_e UNION SELECT c_custkey * 2 FROM customer)"


def rank(edges: str, table: str, iters: int, weight: str = "weight", damping: float = 0.85, jump: str | None = None, start: str | None = None, uniform: bool = False, nodes: str | None = None) -> str:
    """CTEs that end in ``result`` (id, x): the damped walk after a fixed number of rounds."""
    nodes = nodes or f"SELECT src AS id FROM {table} UNION SELECT dst FROM {table}"
    jump = jump or f"{1 - damping} / n"
    start = start or "1.0::DOUBLE / n"
    lost = f" + {damping} * sum(CASE WHEN kind = 1 THEN y ELSE 0 END) / n" if uniform else ""
    if uniform:
        body = f"""SELECT t.it + 1, nodes.id, ({jump}) + coalesce(s.x, 0) + {damping} * t.lost / n
  FROM (SELECT p.it, sum(CASE WHEN p.id NOT IN (SELECT src FROM m) THEN p.x ELSE 0 END) AS lost FROM p WHERE p.it < {iters} GROUP BY p.it) t, cnt, nodes
  LEFT JOIN (SELECT m.dst AS id, sum({damping} * m.w * p.x) AS x FROM p JOIN m ON p.id = m.src GROUP BY m.dst) s ON s.id = nodes.id"""
    else:
        body = f"""SELECT it + 1, id, ({jump}) + sum(y) FROM (
    SELECT p.it, m.dst AS id, {damping} * m.w * p.x AS y FROM p JOIN m ON p.id = m.src UNION ALL SELECT it, id, 0.0 FROM p) q, cnt
  WHERE it < {iters} GROUP BY it, id, n"""
    del lost
    return f"""WITH RECURSIVE {edges},
tot AS (SELECT src, sum({weight}) AS t FROM {table} GROUP BY src),
m AS (SELECT e.src, e.dst, e.{weight} / t AS w FROM {table} e JOIN tot USING (src)) ,
nodes AS ({nodes}), cnt AS (SELECT count(*) AS n FROM nodes),
p(it, id, x) AS (SELECT 0, id, {start} FROM nodes, cnt UNION ALL {body}),
result AS (SELECT id, x FROM p WHERE it = {iters})""".replace("e.1.0", "1.0")


def reach(edges: str, nodes: str, most: int = 15) -> str:
    """CTEs that end in ``dist`` (root, node, d): shortest distances, from walks of up to ``most`` steps over sym (a, b)."""
    return f"""WITH RECURSIVE {edges}, nodes AS ({nodes}),
walk(root, node, d) AS (SELECT id, id, 0 FROM nodes UNION SELECT root, b, d + 1 FROM walk JOIN sym ON node = a WHERE d < {most}),
dist AS (SELECT root, node, min(d) AS d FROM walk GROUP BY root, node)"""


def flood(edges: str, nodes: str, rounds: int = 40) -> str:
    """CTEs that end in ``cc`` (id, component): the least id after so many rounds over sym (a, b)."""
    return f"""WITH RECURSIVE {edges}, nodes AS ({nodes}),
f(it, id, c) AS (SELECT 0, id, id FROM nodes UNION ALL SELECT it + 1, id, min(c) FROM (
  SELECT f.it, sym.b AS id, f.c FROM f JOIN sym ON f.id = sym.a UNION ALL SELECT it, id, c FROM f) q WHERE it < {rounds} GROUP BY it, id),
cc AS (SELECT id, c AS component FROM f WHERE it = {rounds})"""


R = "round({}, 6) + 0.0"
ONE_ROUND = f"WITH {NEXT}, nodes AS (SELECT src AS id FROM next_e UNION SELECT dst FROM next_e)"
COPY_LINES_SYM = LINES + ", shared AS (SELECT line, -row_number() OVER () AS k FROM ln GROUP BY line HAVING count(*) >= 2), bip AS (SELECT doc_id, k FROM ln JOIN shared USING (line)), sym AS (SELECT doc_id AS a, k AS b FROM bip UNION ALL SELECT k, doc_id FROM bip)"
COPY_CC = flood(COPY_LINES_SYM, "SELECT DISTINCT a AS id FROM sym") + ", named AS (SELECT id, min(CASE WHEN id >= 0 THEN id END) OVER (PARTITION BY component) AS component FROM cc), docs AS (SELECT id, component FROM named WHERE id >= 0)"
COPY_DIST = reach(COPY_SYM, "SELECT doc_id AS id FROM documents", 20)
_AREA_OF = """giant AS (SELECT component FROM rad GROUP BY component ORDER BY count(*) DESC, component LIMIT 1),
cut AS (SELECT radius AS cut FROM rad WHERE component = (SELECT component FROM giant) GROUP BY radius ORDER BY count(*) DESC, radius LIMIT 1),
area AS (SELECT id, CASE WHEN component <> (SELECT component FROM giant) THEN 'outsider' WHEN radius <= (SELECT cut FROM cut) THEN 'core' ELSE 'whisker' END AS area FROM rad)"""
COPY_AREA = COPY_DIST + ", rad AS (SELECT root AS id, max(d) AS radius, min(node) AS component FROM dist GROUP BY root), " + _AREA_OF
TRI = """, tri AS (SELECT x.src AS p, x.dst AS q, y.dst AS r FROM {e} x JOIN {e} y ON x.dst = y.src JOIN {e} z ON z.src = x.src AND z.dst = y.dst),
corner AS (SELECT p AS id FROM tri UNION ALL SELECT q FROM tri UNION ALL SELECT r FROM tri), cnt AS (SELECT id, count(*) AS triangles FROM corner GROUP BY id)"""
TALL = "a AS (SELECT vec_id AS row, i - 1 AS col, embedding[i]::DOUBLE AS val FROM embeddings, range(1, 65) t(i)), b AS (SELECT r AS row, c AS col, ((r * 7 + c * 13) % 11 - 5)::DOUBLE AS val FROM range(0, 64) x(r), range(0, 4) y(c) WHERE (r * 7 + c * 13) % 11 <> 5)"
_PRODUCT = f"WITH {TALL} SELECT a.row, b.col, round(sum(a.val * b.val), 6) + 0.0 AS val FROM a JOIN b ON a.col = b.row GROUP BY a.row, b.col"
_RAW = f"WITH {NEXT}, v AS (SELECT src AS id, src::DOUBLE AS x FROM next_e UNION SELECT dst, dst::DOUBLE FROM next_e) SELECT src AS id, round(sum(weight * x), 6) + 0.0 AS val FROM next_e JOIN v ON dst = v.id GROUP BY src"
_SNAP = "(SELECT DISTINCT CAST(ts AS DATE) AS d FROM events)"


def evolution_sql(days: list[str]) -> str:
    """Effective diameter and share of the largest component of cumulative snapshots."""
    parts = []
    for day in days:
        e = f"ne AS (SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS dst FROM events WHERE CAST(ts AS DATE) <= DATE '{day}') WHERE dst IS NOT NULL AND src <> dst), sym AS (SELECT src AS a, dst AS b FROM ne UNION SELECT dst, src FROM ne)"
        parts.append(f"""SELECT * FROM ({reach(e, 'SELECT a AS id FROM sym', 12).replace('SELECT a AS id FROM sym', 'SELECT DISTINCT a AS id FROM sym')},
hist AS (SELECT d, sum(count(*)) OVER (ORDER BY d) AS n FROM dist GROUP BY d), goal AS (SELECT 0.9 * max(n) AS g FROM hist),
hop AS (SELECT min(d) AS h FROM hist, goal WHERE n >= g),
comp AS (SELECT root, min(node) AS c FROM dist GROUP BY root)
SELECT '{day}' AS day, round((SELECT h - 1 + (g - coalesce((SELECT n FROM hist WHERE d = h - 1), 0)) / ((SELECT n FROM hist WHERE d = h) - coalesce((SELECT n FROM hist WHERE d = h - 1), 0)) FROM hop, goal), 6) + 0.0 AS eff_diam,
round((SELECT max(k) FROM (SELECT count(*) AS k FROM comp GROUP BY c))::DOUBLE / (SELECT count(*) FROM comp), 6) + 0.0 AS gcc_share)""")
    return " UNION ALL ".join(parts)


def sketch_sql(k: int, hops: int) -> str:
    names = ", ".join(f"s{i}" for i in range(k))
    return f"WITH RECURSIVE {CONV_SYM}, nodes AS (SELECT conv_id * 100 + turn AS id FROM conversations), {sketches(k, hops)} SELECT id, {names} FROM b WHERE it = {hops}"


def sketches(k: int, hops: int) -> str:
    """CTEs over nodes (id) and sym (a, b): ``b`` (it, id, strings), ``rad`` (id, radius) by the last change, ``est`` (it, id, size)."""
    names = [f"s{i}" for i in range(k)]
    bits = ", ".join(f"{portable_bit_sql('id', i)} AS s{i}" for i in range(k))
    ors = ", ".join(f"bit_or({n}) AS {n}" for n in names)
    moved = " OR ".join(f"{n} <> lag({n}) OVER w" for n in names)
    r = " + ".join(f"bit_count(xor({n}, {n} + 1) >> 1)::DOUBLE" for n in names)
    return f"""b(it, id, {', '.join(names)}) AS (SELECT 0, id, {bits} FROM nodes UNION ALL SELECT it + 1, id, {ors} FROM (
  SELECT b.it, sym.b AS id, {', '.join('b.' + n for n in names)} FROM b JOIN sym ON b.id = sym.a UNION ALL SELECT it, id, {', '.join(names)} FROM b) q WHERE it < {hops} GROUP BY it, id),
rad AS (SELECT id, max(CASE WHEN moved THEN it ELSE 0 END)::INTEGER AS radius FROM (SELECT it, id, {moved} AS moved FROM b WINDOW w AS (PARTITION BY id ORDER BY it)) GROUP BY id),
est AS (SELECT it, id, (pow(2.0, r) - pow(2.0, -1.75 * r)) / {PHI} AS size FROM (SELECT it, id, (0.0::DOUBLE + {r}) / {k} AS r FROM b))"""


#: Of hist (d, n), N(h) by hop: the effective diameter, interpolated.
GOAL = "goal AS (SELECT 0.9 * max(n) AS g FROM hist), hop AS (SELECT min(d) AS h FROM hist, goal WHERE n >= g), eff AS (SELECT CASE WHEN h = 0 THEN 0.0 ELSE h - 1 + (g - (SELECT n FROM hist WHERE d = h - 1)) / ((SELECT n FROM hist WHERE d = h) - (SELECT n FROM hist WHERE d = h - 1)) END AS x, h, (SELECT max(d) FROM hist) AS most FROM hop, goal)"


def evolution_sketch_sql(days: list[str], hops: int = 8) -> str:
    parts = []
    for day in days:
        e = f"ne AS (SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS dst FROM events WHERE CAST(ts AS DATE) <= DATE '{day}') WHERE dst IS NOT NULL AND src <> dst), sym AS (SELECT src AS a, dst AS b FROM ne UNION SELECT dst, src FROM ne)"
        parts.append(f"""SELECT * FROM ({flood(e, 'SELECT DISTINCT a AS id FROM sym', 20)}, {sketches(32, hops)},
hist AS (SELECT it AS d, sum(size) AS n FROM est WHERE it <= (SELECT max(radius) FROM rad) GROUP BY it), {GOAL}
SELECT '{day}' AS day, {R.format('(SELECT x FROM eff)')} AS eff_diam, {R.format('(SELECT max(k) FROM (SELECT count(*) AS k FROM cc GROUP BY component))::DOUBLE / (SELECT count(*) FROM cc)')} AS gcc_share)""")
    return " UNION ALL ".join(parts)


def slope_sql(shares: tuple[int, ...] = (25, 50, 75, 100)) -> str:
    """Slope of the component sizes of the first documents, a share of them each."""
    parts = []
    for q in shares:
        part = f"(SELECT * FROM documents WHERE doc_id <= (SELECT CAST(floor(max(doc_id) * {q} / 100.0) AS BIGINT) FROM documents))"
        lines = COPY_LINES_SYM.replace("FROM documents)", f"FROM {part} d)")
        cc = flood(lines, f"SELECT DISTINCT a AS id FROM sym UNION SELECT doc_id FROM {part} d")
        parts.append(f"""SELECT * FROM ({cc}, s AS (SELECT component, count(*) AS size FROM cc WHERE id >= 0 GROUP BY component),
h AS (SELECT size, count(*) AS n FROM s GROUP BY size), t AS (SELECT * FROM h WHERE size < (SELECT max(size) FROM h))
SELECT {q} AS snapshot, {R.format('regr_slope(ln(n), ln(size))')} AS slope, {R.format('regr_r2(ln(n), ln(size))')} AS r2 FROM t)""")
    return " UNION ALL ".join(parts)


SPIKES = """WITH h AS (SELECT size, count(*) AS n_components FROM (SELECT conv_id, count(*) AS size FROM conversations GROUP BY conv_id) GROUP BY size),
fit AS (SELECT coalesce(regr_slope(ln(n_components), ln(size)), 0) AS a FROM h WHERE size < (SELECT max(size) FROM h)),
l AS (SELECT size, n_components, ln(n_components) - a * ln(size) AS level FROM h, fit),
near AS (SELECT *, list_concat(coalesce(list(level) OVER (ORDER BY size ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING), []), coalesce(list(level) OVER (ORDER BY size ROWS BETWEEN 1 FOLLOWING AND 3 FOLLOWING), [])) AS near FROM l),
r AS (SELECT size, n_components, level - coalesce(list_median(near), level) AS log_ratio FROM near),
m AS (SELECT greatest(ln(2), 3 * 1.4826 * median(abs(log_ratio))) AS least FROM r)
SELECT size, n_components, round(n_components * exp(-log_ratio), 6) + 0.0 AS expected, round(log_ratio, 6) + 0.0 AS log_ratio, log_ratio > least AS is_spike FROM r, m"""


DAYS = ["2024-01-01", "2024-01-03", "2024-01-07", "2024-01-15", "2024-01-30"]
_DEG = f"WITH {NEXT}, ids AS (SELECT src AS id FROM next_e UNION SELECT dst FROM next_e)"

_DIST_SITE = reach(SITE_SYM, "SELECT DISTINCT a AS id FROM sym", 10)
_SEEDS = "seed AS (SELECT user_id AS id, count(*)::DOUBLE / sum(count(*)) OVER () AS mass FROM events WHERE event_type = 'error' AND CAST(ts AS DATE) = (SELECT min(CAST(ts AS DATE)) FROM events) GROUP BY user_id)"
_COPY_SKETCH = flood(COPY_SYM, "SELECT doc_id AS id FROM documents") + ", " + sketches(32, 20)
_COPY_SKETCH_AREA = _COPY_SKETCH.replace("rad AS (", "rad0 AS (") + ", rad AS (SELECT id, radius, component FROM rad0 JOIN cc USING (id)), " + _AREA_OF
_PROFILE = f", deg AS (SELECT id, count(b) AS deg FROM nodes LEFT JOIN sym ON id = a GROUP BY id), top AS (SELECT quantile_cont(deg, 0.9) AS p FROM deg) SELECT area, count(*) AS n, {R.format('avg(deg)')} AS avg_deg, {R.format('avg(CASE WHEN deg > p THEN 1.0 ELSE 0.0 END)')} AS share_top FROM area JOIN deg USING (id), top GROUP BY area"
_LABELS = "WITH l AS (SELECT label, count(*) AS n, row_number() OVER (ORDER BY count(*) DESC, label) - 1 AS axis FROM embeddings GROUP BY label)"
_SHARES = COPY_CC + ", s AS (SELECT component, count(*) AS size FROM docs GROUP BY component), r AS (SELECT size, {c} FROM docs JOIN s USING (component) JOIN documents d ON d.doc_id = docs.id LEFT JOIN labels USING (doc_id)) SELECT size, {c}, count(*) AS n, round(count(*)::DOUBLE / sum(count(*)) OVER (PARTITION BY size), 6) + 0.0 AS share FROM r GROUP BY size, {c}"


def walks(seeds: str, iters: int = 20) -> str:
    """The restarted walk from seed (query, id, mass) over the daily order of events; touched nodes only."""
    return f"""WITH RECURSIVE {NEXT}, {seeds}, tot AS (SELECT src, sum(weight) AS t FROM next_e GROUP BY src), m AS (SELECT src, dst, weight / t AS w FROM next_e JOIN tot USING (src)),
p(it, query, id, x) AS (SELECT 0, query, id, mass FROM seed UNION ALL SELECT it + 1, query, id, sum(y) FROM (
  SELECT p.it, p.query, m.dst AS id, 0.85 * m.w * p.x AS y FROM p JOIN m ON p.id = m.src UNION ALL SELECT t.it, query, id, 0.15 * mass FROM (SELECT DISTINCT it FROM p) t, seed) q WHERE it < {iters} GROUP BY it, query, id)
SELECT query, id, {R.format('x')} AS proximity FROM p WHERE it = {iters}"""


SQL: dict[str, str] = {
    "next_edges": f"WITH {NEXT} SELECT * FROM next_e",
    "web_edges": f"WITH {WEB} SELECT * FROM web_e",
    "site_edges": f"WITH {SITE} SELECT * FROM site_e",
    "copy_edges": f"WITH {COPY} SELECT * FROM copy_e",
    "sim_edges": f"WITH {SIM} SELECT src, dst, {R.format('cosine')} AS cosine FROM sim_e WHERE cosine >= 0.3",
    "label_edges": f"WITH {LABEL} SELECT * FROM label_e",
    "fk_edges": "SELECT 'o:' || o_orderkey AS child, 'c:' || o_custkey AS parent FROM orders UNION ALL SELECT 'c:' || c_custkey, 'n:' || c_nationkey FROM customer UNION ALL SELECT 'n:' || n_nationkey, 'r:' || n_regionkey FROM nation",
    "trade_edges": f"WITH {TRADE} SELECT * FROM trade_e",
    "leak_edges": "SELECT DISTINCT -item_id - 1 AS src, doc_id AS dst FROM documents d, benchmark b WHERE contains(d.text, b.text)",
    "degrees_next": f"{_DEG} SELECT id, (SELECT count(*) FROM next_e WHERE dst = id) AS in_deg, (SELECT count(*) FROM next_e WHERE src = id) AS out_deg FROM ids",
    "matvec_plain": f"{ONE_ROUND} SELECT nodes.id, {R.format('coalesce(sum(weight * src), 0.0)')} AS val FROM nodes LEFT JOIN next_e ON dst = nodes.id GROUP BY nodes.id",
    "step_sum": f"{ONE_ROUND} SELECT nodes.id, count(src) AS val FROM nodes LEFT JOIN next_e ON dst = nodes.id GROUP BY nodes.id",
    "step_min": f"{ONE_ROUND}, s AS (SELECT src AS a, dst AS b FROM next_e UNION SELECT dst, src FROM next_e) SELECT nodes.id, least(nodes.id, min(a)) AS val FROM nodes LEFT JOIN s ON b = nodes.id GROUP BY nodes.id",
    "step_or": f"{ONE_ROUND} SELECT nodes.id, nodes.id | coalesce(bit_or(dst), 0) AS val FROM nodes LEFT JOIN next_e ON src = nodes.id GROUP BY nodes.id",
    "bfs_hops": f"WITH RECURSIVE {SITE_SYM}, w(node, d) AS (SELECT min(a), 0 FROM sym UNION SELECT b, d + 1 FROM w JOIN sym ON node = a WHERE d < 15), m AS (SELECT node, min(d) AS hops FROM w GROUP BY node) SELECT k AS node, hops FROM (SELECT DISTINCT a AS k FROM sym) LEFT JOIN m ON k = node",
    "pagerank_next": rank(NEXT, "next_e", 20) + f" SELECT id, {R.format('x')} AS rank FROM result",
    "pagerank_unweighted": rank(NEXT + ", e1 AS (SELECT src, dst, 1.0::DOUBLE AS weight FROM next_e)", "e1", 20) + f" SELECT id, {R.format('x')} AS rank FROM result",
    "pagerank_fk": f"WITH {FK}, k AS (SELECT count(*) AS n FROM fk_n) SELECT id, {R.format('(0.15 / n) * (1 + 0.85 * (SELECT count(*) FROM fk_e WHERE dst = id))')} AS rank FROM fk_n, k",
    "pagerank_web_leak": rank(WEB + ", e AS (SELECT 'page:' || page_id AS src, target AS dst, 1.0::DOUBLE AS weight FROM web_e)", "e", 10) + f" SELECT id AS node, {R.format('x')} AS rank FROM result",
    "pagerank_web_uniform": rank(WEB + ", e AS (SELECT 'page:' || page_id AS src, target AS dst, 1.0::DOUBLE AS weight FROM web_e)", "e", 10, uniform=True) + f" SELECT id AS node, {R.format('x')} AS rank FROM result",
    "rwr_next": rank(NEXT, "next_e", 20, jump="CASE WHEN id = 0 THEN 0.15 ELSE 0 END", start="CASE WHEN id = 0 THEN 1.0 ELSE 0.0 END::DOUBLE") + f" SELECT id, {R.format('x')} AS proximity FROM result",
    "rwr_leak": "WITH e AS (SELECT DISTINCT -item_id - 1 AS src, doc_id AS dst FROM documents d, benchmark b WHERE contains(d.text, b.text)), q AS (SELECT src, count(*) AS n FROM e GROUP BY src) SELECT e.src AS query, e.src AS id, 0.15::DOUBLE AS proximity FROM e GROUP BY e.src UNION ALL SELECT e.src, e.dst, round(0.15 * 0.85 / n, 6) + 0.0 FROM e JOIN q USING (src)",
    "components_copy": COPY_CC + " SELECT id AS doc_id, component FROM docs",
    "components_contract": COPY_CC + " SELECT id AS doc_id, component FROM docs",
    "components_conv": "SELECT conv_id * 100 + turn AS node, min(conv_id * 100 + turn) OVER (PARTITION BY conv_id) AS component FROM conversations",
    "component_sizes": COPY_CC + ", s AS (SELECT component, count(*) AS size FROM docs GROUP BY component) SELECT size, count(*) AS n_components FROM s GROUP BY size",
    "giant": COPY_CC + f", s AS (SELECT component, count(*) AS size FROM docs GROUP BY component) SELECT component, size, {R.format('size::DOUBLE / (SELECT sum(size) FROM s)')} AS share FROM s ORDER BY size DESC, component LIMIT 1",
    "powerlaw_fit": COPY_CC + f", s AS (SELECT component, count(*) AS size FROM docs GROUP BY component), h AS (SELECT size, count(*) AS n FROM s GROUP BY size), t AS (SELECT * FROM h WHERE size < (SELECT max(size) FROM h)) SELECT {R.format('regr_slope(ln(n), ln(size))')} AS slope, {R.format('regr_intercept(ln(n), ln(size))')} AS intercept, {R.format('regr_r2(ln(n), ln(size))')} AS r2 FROM t",
    "spike_shape_share": "SELECT n AS size, count(*) AS components, 1.0::DOUBLE AS share FROM (SELECT conv_id, count(*) AS n FROM conversations GROUP BY conv_id) GROUP BY n",
    "radius_exact_site": reach(SITE_SYM, "SELECT DISTINCT a AS id FROM sym", 10) + " SELECT root AS node, max(d) AS radius FROM dist GROUP BY root",
    "radius_conv": "SELECT conv_id * 100 + turn AS id, greatest(turn, count(*) OVER (PARTITION BY conv_id) - 1 - turn)::INTEGER AS radius FROM conversations",
    "sketch_bits_conv": sketch_sql(4, 8),
    "neighbourhood_exact": reach(SITE_SYM, "SELECT DISTINCT a AS id FROM sym", 10) + " SELECT d AS hop, (sum(count(*)) OVER (ORDER BY d))::BIGINT AS pairs FROM dist GROUP BY d",
    "radius_plot": COPY_DIST + ", r AS (SELECT root, max(d) AS radius FROM dist GROUP BY root) SELECT radius, count(*) AS n_nodes FROM r GROUP BY radius",
    "modes": COPY_DIST + ", r AS (SELECT root, max(d) AS radius FROM dist GROUP BY root), h AS (SELECT radius, count(*) AS n_nodes FROM r GROUP BY radius) SELECT h.radius, h.n_nodes, h.n_nodes > coalesce(p.n_nodes, 0) AND h.n_nodes >= coalesce(q.n_nodes, 0) AS is_mode FROM h LEFT JOIN h p ON p.radius = h.radius - 1 LEFT JOIN h q ON q.radius = h.radius + 1",
    "areas": COPY_AREA + " SELECT id, area FROM area",
    "area_profile": COPY_AREA + f", deg AS (SELECT id, count(b) AS deg FROM nodes LEFT JOIN sym ON id = a GROUP BY id), top AS (SELECT quantile_cont(deg, 0.9) AS p FROM deg) SELECT area, count(*) AS n, {R.format('avg(deg)')} AS avg_deg, {R.format('avg(CASE WHEN deg > p THEN 1.0 ELSE 0.0 END)')} AS share_top FROM area JOIN deg USING (id), top GROUP BY area",
    "evolution": evolution_sql(DAYS),
    "matmul_two_stage": _PRODUCT,
    "matmul_broadcast": _PRODUCT,
    "matmul_rows": _PRODUCT,
    "matmul_cost": f"WITH {TALL}, n AS (SELECT (SELECT count(*) FROM a) AS na, (SELECT count(*) FROM b) AS nb, (SELECT count(*) FROM a JOIN b ON a.col = b.row) AS t, (SELECT count(*) FROM (SELECT DISTINCT a.row, b.col FROM a JOIN b ON a.col = b.row)) AS c) SELECT 'two_stage' AS method, 2 * (na + nb + t) AS disk_read, c + na + nb + 2 * t AS disk_write, na + nb + t AS network, t AS intermediate FROM n UNION ALL SELECT 'broadcast', na + nb + t, c + t, t, t FROM n",
    "spectrum_label": "SELECT round(count(*) - 1, 4)::DOUBLE AS eigenvalue FROM embeddings GROUP BY label ORDER BY count(*) DESC, label LIMIT 5",
    "eigen_star": "SELECT round(sqrt(max(n)), 4) + 0.0 AS eigenvalue FROM (SELECT count(*) AS n FROM orders GROUP BY o_custkey)",
    "triangles_exact": f"WITH {COPY}{TRI.format(e='copy_e')} SELECT doc_id AS id, coalesce(triangles, 0) AS triangles FROM documents LEFT JOIN cnt ON cnt.id = doc_id",
    "triangles_next": f"WITH {NEXT}, e AS (SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM next_e WHERE src <> dst), ids AS (SELECT src AS i FROM next_e UNION SELECT dst FROM next_e){TRI.format(e='e')} SELECT i AS id, coalesce(triangles, 0) AS triangles FROM ids LEFT JOIN cnt ON cnt.id = i",
    "triangles_label": "SELECT vec_id AS id, ((n - 1) * (n - 2) // 2)::BIGINT AS triangles FROM (SELECT vec_id, count(*) OVER (PARTITION BY label) AS n FROM embeddings)",
    "triangles_spectral_label": "SELECT round(sum(pow(n - 1, 3)) / 6, 2) + 0.0 AS total FROM (SELECT count(*) AS n FROM embeddings GROUP BY label)",
    "degree_triangle_outliers": f"WITH {COPY}{TRI.format(e='copy_e')}, sym AS (SELECT src AS a, dst AS b FROM copy_e UNION SELECT dst, src FROM copy_e), deg AS (SELECT a AS id, count(*) AS degree FROM sym GROUP BY a) SELECT id, degree, triangles, {R.format('2.0 * triangles / (degree * (degree - 1))')} AS ratio FROM deg JOIN cnt USING (id)",
    "clustering_coefficient": f"WITH {COPY}{TRI.format(e='copy_e')}, sym AS (SELECT src AS a, dst AS b FROM copy_e UNION SELECT dst, src FROM copy_e), deg AS (SELECT a AS id, count(*) AS degree FROM sym GROUP BY a) SELECT doc_id AS id, CASE WHEN degree > 1 THEN {R.format('2.0 * coalesce(triangles, 0) / (degree * (degree - 1))')} ELSE 0.0 END AS coefficient FROM documents LEFT JOIN deg ON deg.id = doc_id LEFT JOIN cnt ON cnt.id = doc_id",
    "near_cliques": "SELECT count(*) AS size, 1.0::DOUBLE AS density FROM embeddings GROUP BY label ORDER BY count(*) DESC, label LIMIT 3",
    "raw_matvec": _RAW,
    "block_matvec": _RAW,
    "packed_gamma_matvec": _RAW,
    "packed_gzip_matvec": _RAW,
    "clustered_matvec": _RAW,
    "block_stats": "SELECT count(*) AS blocks, sum(n)::BIGINT AS nnz, round(sum(n)::DOUBLE / (count(*) * 4096), 6) + 0.0 AS density FROM (SELECT l_partkey // 64 AS bi, l_suppkey // 64 AS bj, count(*) AS n FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) GROUP BY ALL)",
    "packed_roundtrip": "SELECT DISTINCT l_partkey AS src, l_suppkey AS dst FROM lineitem",
    "snapshot_delta": "WITH d AS (SELECT CAST(ts AS DATE) AS day, user_id AS src, lead(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS dst FROM events), a AS (SELECT DISTINCT src, dst FROM d WHERE dst IS NOT NULL AND day = DATE '2024-01-01'), b AS (SELECT DISTINCT src, dst FROM d WHERE dst IS NOT NULL AND day = DATE '2024-01-02') SELECT src, dst, 'gone' AS change FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT src, dst, 'new' FROM (SELECT * FROM b EXCEPT SELECT * FROM a) UNION ALL SELECT src, dst, 'kept' FROM (SELECT * FROM a INTERSECT SELECT * FROM b)",
    "asof_snapshot": f"WITH s AS (SELECT (d + INTERVAL 12 HOUR)::TIMESTAMP AS noon FROM {_SNAP}) SELECT event_id, CAST(noon AS VARCHAR) AS snapshot FROM events ASOF LEFT JOIN s ON ts >= noon",
    "interval_join": "SELECT e.event_id AS error_id, f.event_id AS near_id FROM events e JOIN events f ON e.user_id = f.user_id AND f.event_id <> e.event_id AND f.ts BETWEEN e.ts - INTERVAL 10 MINUTE AND e.ts + INTERVAL 10 MINUTE WHERE e.event_type = 'error'",
    "rollup_profile": "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)",
    "cube_profile": "SELECT lang, quality, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY CUBE (lang, quality)",
    "grouping_sets_profile": "SELECT r_name, n_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY GROUPING SETS ((r_name, n_name), (c_mktsegment), ())",
    "pivot_events": "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'error') AS error FROM events GROUP BY user_id",
    "session_windows": "WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, CAST(min(ts) AS VARCHAR) AS start, count(*) AS n FROM s GROUP BY user_id, k",
    "tumbling_degree": "SELECT user_id, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, count(*) AS n FROM events GROUP BY ALL",
    "sliding_degree": "SELECT user_id, CAST(time_bucket(INTERVAL 6 HOUR, ts) - to_hours(6 * k) AS VARCHAR) AS start, count(*) AS n FROM events, range(0, 4) t(k) GROUP BY ALL",
    "isolated_nodes": f"WITH {SIM}, e AS (SELECT * FROM sim_e WHERE cosine >= 0.3) SELECT vec_id AS id FROM embeddings WHERE vec_id NOT IN (SELECT src FROM e UNION SELECT dst FROM e)",
    "topk_rank": rank(NEXT, "next_e", 20) + f", r AS (SELECT id, {R.format('x')} AS rank FROM result) SELECT id, rank, row_number() OVER (ORDER BY rank DESC, id)::INTEGER AS pos FROM r QUALIFY pos <= 10",
    "topk_per_group": "SELECT n_regionkey, n_nationkey AS id, n, row_number() OVER (PARTITION BY n_regionkey ORDER BY n DESC, n_nationkey)::INTEGER AS pos FROM (SELECT n_regionkey, n_nationkey, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL) QUALIFY pos <= 2",
    "json_props_graph": "SELECT user_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS weight FROM events WHERE json_extract(props, '$.k') IS NOT NULL GROUP BY ALL",
    "pagerank_control": rank(NEXT, "next_e", 5) + f" SELECT id, {R.format('x')} AS rank FROM result",
    "pagerank_web_self": rank(WEB + ", e0 AS (SELECT 'page:' || page_id AS src, target AS dst, 1.0::DOUBLE AS weight FROM web_e), e AS (SELECT * FROM e0 UNION ALL SELECT DISTINCT dst, dst, 1.0 FROM e0 WHERE dst NOT IN (SELECT src FROM e0))", "e", 10) + f" SELECT id AS node, {R.format('x')} AS rank FROM result",
    "rwr_seedset": walks(_SEEDS.replace("user_id AS id", "0::BIGINT AS query, user_id AS id")),
    "rwr_queries": walks("seed AS (SELECT DISTINCT src AS query, src AS id, 1.0::DOUBLE AS mass FROM (SELECT src FROM next_e UNION SELECT dst FROM next_e) WHERE src % 100 = 0)"),
    "spikes_conv": SPIKES,
    "slope_over_time": slope_sql(),
    "attribute_share": _SHARES.format(c="lang"),
    "attribute_share_source": _SHARES.format(c="source"),
    "attribute_share_toxic": _SHARES.format(c="toxic"),
    "radius_sketch_conv": f"WITH RECURSIVE {CONV_SYM}, nodes AS (SELECT conv_id * 100 + turn AS id FROM conversations), {sketches(32, 9)} SELECT id, radius FROM rad",
    "radius_sketch_next": f"WITH RECURSIVE {NEXT}, sym AS (SELECT src AS a, dst AS b FROM next_e WHERE src <> dst UNION SELECT dst, src FROM next_e WHERE src <> dst), nodes AS (SELECT src AS id FROM next_e UNION SELECT dst FROM next_e), {sketches(32, 6)}, last AS (SELECT id, size AS most FROM est WHERE it = 6) SELECT id, min(it)::INTEGER AS radius FROM est JOIN last USING (id) WHERE size >= 0.9 * most GROUP BY id",
    "sketch_accuracy_conv": f"WITH RECURSIVE {CONV_SYM}, nodes AS (SELECT conv_id * 100 + turn AS id FROM conversations), {sketches(32, 9)}, ex AS (SELECT conv_id * 100 + turn AS id, greatest(turn, count(*) OVER (PARTITION BY conv_id) - 1 - turn) AS r FROM conversations) SELECT {R.format('(SELECT sum(size) FROM est WHERE it = 9) / (SELECT sum(n * n) FROM (SELECT count(*) AS n FROM conversations GROUP BY conv_id)) - 1')} AS pairs_error, {R.format('avg(CASE WHEN radius = r THEN 1.0 ELSE 0.0 END)')} AS hit_rate, count(*) FILTER (WHERE radius > r) AS over, count(*) AS nodes FROM rad JOIN ex USING (id)",
    "diameter_site": _DIST_SITE + f", hist AS (SELECT d, (sum(count(*)) OVER (ORDER BY d))::DOUBLE AS n FROM dist GROUP BY d), {GOAL} SELECT most::INTEGER AS diameter, h::INTEGER AS effective, {R.format('x')} AS interpolated FROM eff",
    "radius_plot_sketch": _COPY_SKETCH + " SELECT radius, count(*) AS n_nodes FROM rad GROUP BY radius",
    "modes_sketch": _COPY_SKETCH + ", h AS (SELECT radius, count(*) AS n_nodes FROM rad GROUP BY radius) SELECT h.radius, h.n_nodes, h.n_nodes > coalesce(p.n_nodes, 0) AND h.n_nodes >= coalesce(q.n_nodes, 0) AS is_mode FROM h LEFT JOIN h p ON p.radius = h.radius - 1 LEFT JOIN h q ON q.radius = h.radius + 1",
    "areas_sketch": _COPY_SKETCH_AREA + " SELECT id, area FROM area",
    "area_profile_sketch": _COPY_SKETCH_AREA + _PROFILE,
    "evolution_sketch": evolution_sketch_sql(DAYS),
    "eigen_label": "SELECT round(max(n) - 1, 3)::DOUBLE AS eigenvalue FROM (SELECT count(*) AS n FROM embeddings GROUP BY label)",
    "solvers_label": "SELECT m AS method, (SELECT round(max(n) - 1, 3)::DOUBLE FROM (SELECT count(*) AS n FROM embeddings GROUP BY label)) AS eigenvalue FROM (VALUES ('power'), ('simultaneous'), ('lanczos_none'), ('lanczos_full'), ('lanczos_selective')) t(m)",
    "triangles_spectral_label_all": "SELECT round(sum(pow(n - 1, 3)) / 6, 2) + 0.0 AS total FROM (SELECT count(*) AS n FROM embeddings GROUP BY label)",
    "near_cliques_all": "SELECT count(*) AS size, 1.0::DOUBLE AS density FROM embeddings GROUP BY label",
    "communities_label": _LABELS + " SELECT axis::INTEGER AS community, n FROM l WHERE axis < 5 UNION ALL SELECT NULL, sum(n)::BIGINT FROM l WHERE axis >= 5",
    "triangles_spectral_node": "SELECT vec_id AS id, round(pow(n - 1, 3) / (2 * n), 3) + 0.0 AS triangles FROM (SELECT vec_id, count(*) OVER (PARTITION BY label) AS n FROM embeddings)",
    "triangle_accuracy_label": "SELECT round(a, 2) + 0.0 AS approx, e::BIGINT AS exact, round(a / e - 1, 6) + 0.0 AS error FROM (SELECT sum(pow(n - 1, 3)) / 6 AS a, sum(n * (n - 1) * (n - 2) // 6) AS e FROM (SELECT count(*) AS n FROM embeddings GROUP BY label))",
    "outliers_spectral_label": "SELECT vec_id AS id, n - 1 AS degree, round(pow(n - 1, 3) / (2 * n), 3) + 0.0 AS triangles, round(pow(n - 1, 2) / (n * (n - 2.0)), 4) + 0.0 AS ratio FROM (SELECT vec_id, count(*) OVER (PARTITION BY label) AS n FROM embeddings)",
    "near_cliques_noise": _LABELS + " SELECT axis::INTEGER AS axis, label, 1.0::DOUBLE AS purity, n AS size FROM l WHERE axis < 4",
    "ee_plot_label": _LABELS + " SELECT vec_id AS id, CASE WHEN axis = 0 THEN round(1 / sqrt(n), 4) ELSE 0.0 END AS x, CASE WHEN axis = 1 THEN round(1 / sqrt(n), 4) ELSE 0.0 END AS y FROM embeddings JOIN l USING (label)",
    "eigenspokes_label": "SELECT i, j, 1.0::DOUBLE AS spoke_score FROM (VALUES (0, 1), (0, 2), (1, 2)) t(i, j)",
    "degree_plot": f"{_DEG}, d AS (SELECT (SELECT count(*) FROM next_e WHERE dst = id) + (SELECT count(*) FROM next_e WHERE src = id) AS deg FROM ids) SELECT CAST(floor(ln(deg) / ln(2)) AS BIGINT) AS bin, count(*) AS n, pow(2.0, floor(ln(deg) / ln(2))) AS low FROM d WHERE deg > 0 GROUP BY 1, 3",
}
SQL |= {f"{k}_{x}": SQL[k] for k, xs in (("pagerank_next", ("block", "packed", "gzip", "clustered")), ("pagerank_web_uniform", ("packed",)), ("components_conv", ("packed", "clustered")), ("sketch_bits_conv", ("packed", "clustered")), ("spectrum_label", ("packed", "clustered"))) for x in xs}
