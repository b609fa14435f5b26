"""DuckDB statements that check the queries.

Twigs of up to four nodes are joined and aggregated shape by shape, not level by level as the
library does; larger ones, which have too many shapes to write out, level by level (``_levels``).
"""

from __future__ import annotations

NODES = {
    "commerce": """li AS (SELECT row_number() OVER () AS i, l_orderkey, l_returnflag, l_linestatus, p_type FROM lineitem JOIN part ON l_partkey = p_partkey),
node AS (
  SELECT 10 * r_regionkey::BIGINT AS id, NULL::BIGINT AS up, 'region' AS label FROM region
  UNION ALL SELECT 10 * n_nationkey::BIGINT + 1, 10 * n_regionkey::BIGINT, 'nation' FROM nation
  UNION ALL SELECT 10 * s_suppkey + 2, 10 * s_nationkey::BIGINT + 1, 'supplier' FROM supplier
  UNION ALL SELECT 10 * c_custkey + 3, 10 * c_nationkey::BIGINT + 1, 'customer' FROM customer
  UNION ALL SELECT NULL, 10 * c_custkey + 3, 'seg:' || c_mktsegment FROM customer
  UNION ALL SELECT 10 * o_orderkey + 4, 10 * o_custkey + 3, 'order' FROM orders
  UNION ALL SELECT NULL, 10 * o_orderkey + 4, 'status:' || o_orderstatus FROM orders
  UNION ALL SELECT NULL, 10 * o_orderkey + 4, 'prio:' || substr(o_orderpriority, 1, 1) FROM orders
  UNION ALL SELECT 10 * i + 5, 10 * l_orderkey + 4, 'item' FROM li
  UNION ALL SELECT NULL, 10 * i + 5, 'flag:' || l_returnflag FROM li
  UNION ALL SELECT NULL, 10 * i + 5, 'line:' || l_linestatus FROM li
  UNION ALL SELECT NULL, 10 * i + 5, 'type:' || p_type FROM li
)""",
    "session": """ev AS (SELECT event_id, user_id, CAST(ts AS DATE) - DATE '1970-01-01' AS day, event_type, CAST(json_extract_string(props, '$.k') AS INT) // 20 AS k FROM events),
node AS (
  SELECT DISTINCT 10 * user_id AS id, NULL::BIGINT AS up, 'user' AS label FROM ev
  UNION ALL SELECT DISTINCT 10 * (user_id * 100000 + day) + 1, 10 * user_id, 'day' FROM ev
  UNION ALL SELECT 10 * event_id + 2, 10 * (user_id * 100000 + day) + 1, event_type FROM ev
  UNION ALL SELECT NULL, 10 * event_id + 2, 'k' || k FROM ev
)""",
    "reply": """turns AS (SELECT conv_id, role, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS i FROM conversations),
node AS (
  SELECT DISTINCT conv_id * 100000 AS id, NULL::BIGINT AS up, 'conv' AS label FROM turns
  UNION ALL SELECT conv_id * 100000 + i, conv_id * 100000 + i - 1, role FROM turns
)""",
    "prose": r"""d AS (SELECT doc_id, source, lang, text, dense_rank() OVER (ORDER BY source) AS s, dense_rank() OVER (ORDER BY source, lang) AS sl FROM documents),
pa AS (SELECT row_number() OVER () AS i, doc_id, w FROM (SELECT doc_id, len(regexp_extract_all(unnest(string_split(text, chr(10))), '\S+')) AS w FROM d) WHERE w > 0),
node AS (
  SELECT DISTINCT 10 * s AS id, NULL::BIGINT AS up, 'source' AS label FROM d
  UNION ALL SELECT DISTINCT 10 * sl + 1, 10 * s, 'lang:' || lang FROM d
  UNION ALL SELECT 10 * doc_id + 2, 10 * sl + 1, 'doc' FROM d
  UNION ALL SELECT NULL, 10 * doc_id + 2, 'quality:' || quality FROM labels JOIN d USING (doc_id)
  UNION ALL SELECT NULL, 10 * doc_id + 2, 'toxic:' || toxic FROM labels JOIN d USING (doc_id)
  UNION ALL SELECT 10 * i + 3, 10 * doc_id + 2, 'para' FROM pa
  UNION ALL SELECT NULL, 10 * i + 3, 'len:' || CASE WHEN w < 20 THEN 0 WHEN w < 100 THEN 20 WHEN w < 500 THEN 100 ELSE 500 END FROM pa
)""",
    "dom": r"""tok AS (
  SELECT page_id, unnest(t) AS tag, unnest(range(1, len(t) + 1)) AS i FROM (
    SELECT page_id, list_transform(regexp_extract_all(regexp_replace(html, '(?s)<script>.*?</script>', '<script></script>', 'g'), '<[a-zA-Z][a-zA-Z0-9]*|</[a-zA-Z][a-zA-Z0-9]*'), lambda x: lower(x[2:])) AS t FROM pages)
), open AS (
  SELECT page_id, i, tag, last_value(CASE WHEN tag = 'article' THEN i WHEN tag = '/article' THEN -1 END IGNORE NULLS) OVER w AS article,
    last_value(CASE WHEN tag IN ('p', 'h1') THEN i END IGNORE NULLS) OVER w AS p, last_value(CASE WHEN tag = 'b' THEN i END IGNORE NULLS) OVER w AS b,
    last_value(CASE WHEN tag = 'ul' THEN i END IGNORE NULLS) OVER w AS ul, last_value(CASE WHEN tag = 'li' THEN i END IGNORE NULLS) OVER w AS li,
    last_value(CASE WHEN tag IN ('nav', 'div', 'footer') THEN i END IGNORE NULLS) OVER w AS box,
    min(CASE WHEN tag = 'html' THEN i END) OVER (PARTITION BY page_id) AS html, min(CASE WHEN tag = 'head' THEN i END) OVER (PARTITION BY page_id) AS head, min(CASE WHEN tag = 'body' THEN i END) OVER (PARTITION BY page_id) AS body
  FROM tok WINDOW w AS (PARTITION BY page_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), node AS (
  SELECT page_id * 1000000 AS id, NULL::BIGINT AS up, '#doc' AS label FROM pages
  UNION ALL SELECT page_id * 1000000 + i, page_id * 1000000 + CASE tag WHEN 'html' THEN 0 WHEN 'head' THEN html WHEN 'body' THEN html WHEN 'meta' THEN head WHEN 'title' THEN head WHEN 'style' THEN head
    WHEN 'script' THEN head WHEN 'p' THEN article WHEN 'h1' THEN article WHEN 'b' THEN p WHEN 'br' THEN b WHEN 'ul' THEN box WHEN 'li' THEN ul WHEN 'a' THEN li ELSE body END, tag
  FROM open WHERE tag NOT LIKE '/%'
)""",
}

#: Shape by shape: labels a..d of the twig, its code and its count.
SHAPES = """edge AS (SELECT c.up AS pid, p.label AS a, c.id AS cid, c.label AS b, p.up AS pup FROM node c JOIN node p ON c.up = p.id),
fan AS (SELECT pid, any_value(pup) AS pup, a, b, count(*) AS n FROM edge GROUP BY pid, a, b),
fork AS (SELECT x.pid, any_value(x.pup) AS pup, x.a, x.b, y.b AS c, sum(x.n * y.n) AS n FROM fan x JOIN fan y ON x.pid = y.pid AND x.b < y.b GROUP BY x.pid, x.a, x.b, y.b),
chain AS (SELECT e.pid, any_value(e.pup) AS pup, e.a, e.b, f.b AS c, sum(f.n) AS n FROM edge e JOIN fan f ON e.cid = f.pid GROUP BY e.pid, e.a, e.b, f.b),
s1 AS (SELECT label AS code, count(*) AS sigma FROM node GROUP BY label),
s2 AS (SELECT a, b, a || '(' || b || ')' AS code, sum(n) AS sigma FROM fan GROUP BY a, b),
s3f AS (SELECT a, b, c, a || '(' || b || ',' || c || ')' AS code, sum(n) AS sigma FROM fork GROUP BY a, b, c),
s3c AS (SELECT a, b, c, a || '(' || b || '(' || c || '))' AS code, sum(n) AS sigma FROM chain GROUP BY a, b, c),
s4star AS (SELECT x.a, x.b, x.c, y.b AS d, x.a || '(' || x.b || ',' || x.c || ',' || y.b || ')' AS code, sum(x.n * y.n) AS sigma FROM fork x JOIN fan y ON x.pid = y.pid AND x.c < y.b GROUP BY x.a, x.b, x.c, y.b),
s4path AS (SELECT e.a, e.b, f.b AS c, f.c AS d, e.a || '(' || e.b || '(' || f.b || '(' || f.c || ')))' AS code, sum(f.n) AS sigma FROM edge e JOIN chain f ON e.cid = f.pid GROUP BY e.a, e.b, f.b, f.c),
s4low AS (SELECT e.a, e.b, f.b AS c, f.c AS d, e.a || '(' || e.b || '(' || f.b || ',' || f.c || '))' AS code, sum(f.n) AS sigma FROM edge e JOIN fork f ON e.cid = f.pid GROUP BY e.a, e.b, f.b, f.c),
s4top AS (SELECT x.a, x.b, x.c, y.b AS d, CASE WHEN x.b < y.b THEN x.a || '(' || x.b || '(' || x.c || '),' || y.b || ')' ELSE x.a || '(' || y.b || ',' || x.b || '(' || x.c || '))' END AS code, sum(x.n * y.n) AS sigma
  FROM chain x JOIN fan y ON x.pid = y.pid AND x.b <> y.b GROUP BY x.a, x.b, x.c, y.b),
s3 AS (SELECT code, sigma FROM s3f UNION ALL SELECT code, sigma FROM s3c),
s4 AS (SELECT code, sigma FROM s4star UNION ALL SELECT code, sigma FROM s4path UNION ALL SELECT code, sigma FROM s4low UNION ALL SELECT code, sigma FROM s4top),
every AS (SELECT code, 1 AS size, sigma FROM s1 UNION ALL SELECT code, 2, sigma FROM s2 UNION ALL SELECT code, 3, sigma FROM s3 UNION ALL SELECT code, 4, sigma FROM s4)"""

_BELOW = "coalesce((SELECT sigma FROM s2 z WHERE z.a = {0} AND z.b = {1}), 0)"
#: Estimates of the twigs of four nodes from those of three and two.
ESTIMATES4 = """e2 AS (SELECT a, b, sigma::DOUBLE AS s FROM s2), ef AS (SELECT a, b, c, sigma::DOUBLE AS s FROM s3f), ec AS (SELECT a, b, c, sigma::DOUBLE AS s FROM s3c),
est AS (
  SELECT q.code, q.sigma, bd.s * bc.s / b.s AS peel, (bd.s * bc.s / b.s + cd.s * bc.s / c.s + cd.s * bd.s / d.s) / 3 AS peel_vote, bc.s * cd.s / c.s AS cover
  FROM s4star q JOIN ef bc ON bc.a = q.a AND bc.b = q.b AND bc.c = q.c JOIN ef bd ON bd.a = q.a AND bd.b = q.b AND bd.c = q.d JOIN ef cd ON cd.a = q.a AND cd.b = q.c AND cd.c = q.d
    JOIN e2 b ON b.a = q.a AND b.b = q.b JOIN e2 c ON c.a = q.a AND c.b = q.c JOIN e2 d ON d.a = q.a AND d.b = q.d
  UNION ALL
  SELECT q.code, q.sigma, x.s * y.s / z.s, x.s * y.s / z.s, x.s * y.s / z.s FROM s4path q JOIN ec x ON x.a = q.a AND x.b = q.b AND x.c = q.c JOIN ec y ON y.a = q.b AND y.b = q.c AND y.c = q.d JOIN e2 z ON z.a = q.b AND z.b = q.c
  UNION ALL
  SELECT q.code, q.sigma, x.s * y.s / t.s, (x.s * y.s / t.s + f.s * x.s / c.s + f.s * y.s / d.s) / 3, x.s * y.s / t.s
  FROM s4low q JOIN ec x ON x.a = q.a AND x.b = q.b AND x.c = q.c JOIN ec y ON y.a = q.a AND y.b = q.b AND y.c = q.d JOIN ef f ON f.a = q.b AND f.b = q.c AND f.c = q.d
    JOIN e2 t ON t.a = q.a AND t.b = q.b JOIN e2 c ON c.a = q.b AND c.b = q.c JOIN e2 d ON d.a = q.b AND d.b = q.d
  UNION ALL
  SELECT q.code, q.sigma, x.s * y.s / t.s, x.s * y.s / t.s, x.s * y.s / t.s
  FROM s4top q JOIN ec x ON x.a = q.a AND x.b = q.b AND x.c = q.c JOIN ef y ON y.a = q.a AND y.b = least(q.b, q.d) AND y.c = greatest(q.b, q.d) JOIN e2 t ON t.a = q.a AND t.b = q.b
), long AS (SELECT code, sigma, method, sigma_hat FROM est UNPIVOT (sigma_hat FOR method IN (peel, peel_vote, cover)))"""

#: The product of edge counts over label counts: what two levels say of a twig of four nodes.
INDEPENDENT4 = """n1 AS (SELECT code AS l, sigma::DOUBLE AS s FROM s1), e2 AS (SELECT a, b, sigma::DOUBLE AS s FROM s2),
two AS (
  SELECT q.code, q.sigma, x.s * y.s * z.s / (n.s * n.s) AS sigma_hat FROM s4star q JOIN e2 x ON x.a = q.a AND x.b = q.b JOIN e2 y ON y.a = q.a AND y.b = q.c JOIN e2 z ON z.a = q.a AND z.b = q.d JOIN n1 n ON n.l = q.a
  UNION ALL
  SELECT q.code, q.sigma, x.s * y.s * z.s / (n.s * m.s) FROM s4path q JOIN e2 x ON x.a = q.a AND x.b = q.b JOIN e2 y ON y.a = q.b AND y.b = q.c JOIN e2 z ON z.a = q.c AND z.b = q.d JOIN n1 n ON n.l = q.b JOIN n1 m ON m.l = q.c
  UNION ALL
  SELECT q.code, q.sigma, x.s * y.s * z.s / (n.s * n.s) FROM s4low q JOIN e2 x ON x.a = q.a AND x.b = q.b JOIN e2 y ON y.a = q.b AND y.b = q.c JOIN e2 z ON z.a = q.b AND z.b = q.d JOIN n1 n ON n.l = q.b
  UNION ALL
  SELECT q.code, q.sigma, x.s * y.s * z.s / (n.s * m.s) FROM s4top q JOIN e2 x ON x.a = q.a AND x.b = q.b JOIN e2 y ON y.a = q.b AND y.b = q.c JOIN e2 z ON z.a = q.a AND z.b = q.d JOIN n1 n ON n.l = q.a JOIN n1 m ON m.l = q.b
)"""

_CHOSEN = "pos AS (SELECT code, size, sigma, place FROM (SELECT *, row_number() OVER (PARTITION BY size ORDER BY md5(code)) AS place FROM every WHERE size BETWEEN {lo} AND {hi}) WHERE place <= 300)"
_SCORED = """asked AS (SELECT pos.code, pos.sigma, long.method, long.sigma_hat FROM pos JOIN long ON pos.code = long.code WHERE size = 4),
bound AS (SELECT greatest(10.0, quantile_disc(sigma, 0.1))::DOUBLE AS s FROM pos WHERE size = 4),
scored AS (SELECT method, abs(sigma - sigma_hat) / greatest(sigma, s) AS err, s FROM asked, bound)"""
_PREDICTED3 = """p3 AS (
  SELECT f.code, f.sigma::HUGEINT AS sigma, x.sigma::HUGEINT AS l, y.sigma::HUGEINT AS r, n.sigma::HUGEINT AS m FROM s3f f JOIN s2 x ON x.a = f.a AND x.b = f.b JOIN s2 y ON y.a = f.a AND y.b = f.c JOIN s1 n ON n.code = f.a
  UNION ALL
  SELECT f.code, f.sigma, x.sigma, y.sigma, n.sigma FROM s3c f JOIN s2 x ON x.a = f.a AND x.b = f.b JOIN s2 y ON y.a = f.b AND y.b = f.c JOIN s1 n ON n.code = f.b
)"""


def _levels(carrier: str, m: int, *parts: str) -> str:
    """``every``: all twigs of at most m nodes. r: patterns that a node roots, grown branch by branch; b: their sums below parents."""
    steps = ["r1 AS MATERIALIZED (SELECT id, up, label, label AS code, '' AS last, 1::HUGEINT AS c FROM node)"]
    for size in range(2, m + 1):
        steps.append(f"b{size - 1} AS MATERIALIZED (SELECT up AS id, label AS branch, code AS bcode, sum(c) AS s FROM r{size - 1} WHERE up IS NOT NULL GROUP BY up, label, code)")
        grown = [f"SELECT r.id, r.up, r.label, CASE WHEN last = '' THEN code || '(' || bcode || ')' ELSE substr(code, 1, length(code) - 1) || ',' || bcode || ')' END AS code, branch AS last, c * s AS c FROM r{a} r JOIN b{size - a} b ON r.id = b.id AND branch > last" for a in range(1, size)]
        steps.append(f"r{size} AS MATERIALIZED ({' UNION ALL '.join(grown)})")
    steps.append("every AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT code, {size} AS size, sum(c) AS sigma FROM r{size} GROUP BY code" for size in range(1, m + 1)) + ")")
    return "WITH " + ",\n".join((NODES[carrier], *steps, *parts)) + "\n"


def _with(carrier: str, *parts: str) -> str:
    return "WITH " + ",\n".join((NODES[carrier], SHAPES, *parts)) + "\n"


def _prune(carrier: str, deltas) -> str:
    grid = ", ".join(f"({d!r}::DOUBLE)" for d in deltas)
    return _with(carrier, _PREDICTED3, f"grid(delta) AS (VALUES {grid})", "tested AS (SELECT delta, code, CASE WHEN delta = 0 THEN l * r <> sigma * m ELSE abs(sigma - l::DOUBLE * r / m) > delta * sigma END AS keep FROM p3, grid)") + (
        "SELECT delta, CAST(size AS BIGINT) AS size, count(*) AS n, count(*) AS kept, CAST(sum(strlen(code) + 8) AS BIGINT) AS bytes, CAST(sum(strlen(code) + 8) AS BIGINT) AS kept_bytes FROM every, grid WHERE size <= 2 GROUP BY delta, size\n"
        "UNION ALL SELECT delta, 3, count(*), count(*) FILTER (WHERE keep), CAST(sum(strlen(code) + 8) AS BIGINT), CAST(coalesce(sum(strlen(code) + 8) FILTER (WHERE keep), 0) AS BIGINT) FROM tested GROUP BY delta"
    )


#: What a summary pruned at a tolerance says of twigs of three nodes (v), and whether it keeps those of three and four.
_SAVED = """grid(delta) AS (VALUES (0.0::DOUBLE), (0.01), (0.05), (0.1), (0.2), (0.3)),
t3 AS (
  SELECT 'f' AS kind, f.a, f.b, f.c, f.code, f.sigma::HUGEINT AS sigma, x.sigma::HUGEINT AS l, y.sigma::HUGEINT AS r, n.sigma::HUGEINT AS m FROM s3f f JOIN s2 x ON x.a = f.a AND x.b = f.b JOIN s2 y ON y.a = f.a AND y.b = f.c JOIN s1 n ON n.code = f.a
  UNION ALL
  SELECT 'c', f.a, f.b, f.c, f.code, f.sigma, x.sigma, y.sigma, n.sigma FROM s3c f JOIN s2 x ON x.a = f.a AND x.b = f.b JOIN s2 y ON y.a = f.b AND y.b = f.c JOIN s1 n ON n.code = f.b
), v3 AS (
  SELECT *, CASE WHEN keep OR delta = 0 THEN sigma::DOUBLE ELSE l::DOUBLE * r / m END AS v FROM (
    SELECT *, CASE WHEN delta = 0 THEN l * r <> sigma * m ELSE abs(sigma - l::DOUBLE * r / m) > delta * sigma END AS keep FROM t3, grid)
), s2v AS (SELECT a, b, sigma::DOUBLE AS v, sigma FROM s2),
t4 AS (
  SELECT x.delta, q.code, q.sigma, x.v AS l, y.v AS r, z.v AS m, x.sigma AS el, y.sigma AS er, z.sigma AS em FROM s4star q JOIN v3 x ON x.kind = 'f' AND x.a = q.a AND x.b = q.b AND x.c = q.d JOIN v3 y ON y.kind = 'f' AND y.a = q.a AND y.b = q.b AND y.c = q.c AND y.delta = x.delta JOIN s2v z ON z.a = q.a AND z.b = q.b
  UNION ALL
  SELECT x.delta, q.code, q.sigma, x.v, y.v, z.v, x.sigma, y.sigma, z.sigma FROM s4path q JOIN v3 x ON x.kind = 'c' AND x.a = q.a AND x.b = q.b AND x.c = q.c JOIN v3 y ON y.kind = 'c' AND y.a = q.b AND y.b = q.c AND y.c = q.d AND y.delta = x.delta JOIN s2v z ON z.a = q.b AND z.b = q.c
  UNION ALL
  SELECT x.delta, q.code, q.sigma, x.v, y.v, z.v, x.sigma, y.sigma, z.sigma FROM s4low q JOIN v3 x ON x.kind = 'c' AND x.a = q.a AND x.b = q.b AND x.c = q.c JOIN v3 y ON y.kind = 'c' AND y.a = q.a AND y.b = q.b AND y.c = q.d AND y.delta = x.delta JOIN s2v z ON z.a = q.a AND z.b = q.b
  UNION ALL
  SELECT x.delta, q.code, q.sigma, x.v, y.v, z.v, x.sigma, y.sigma, z.sigma FROM s4top q JOIN v3 x ON x.kind = 'c' AND x.a = q.a AND x.b = q.b AND x.c = q.c JOIN v3 y ON y.kind = 'f' AND y.a = q.a AND y.b = least(q.b, q.d) AND y.c = greatest(q.b, q.d) AND y.delta = x.delta JOIN s2v z ON z.a = q.a AND z.b = q.b
), judged AS (
  SELECT delta, code, true AS keep FROM every, grid WHERE size <= 2 UNION ALL SELECT delta, code, keep FROM v3
  UNION ALL SELECT delta, code, CASE WHEN delta = 0 THEN el::HUGEINT * er <> sigma::HUGEINT * em ELSE abs(sigma - l * r / m) > delta * sigma END FROM t4
)"""

_TREES = {"commerce": "1"}

#: Counts and fan-outs of the worked forest, one row for each of its four nodes c.
_WORKED = """WITH fan(d, e, f) AS (VALUES (1, 4, 26), (0, 4, 2), (0, 4, 2), (11, 2, 2)),
told AS (SELECT 2 * 1 * (count(*) / 2) * (sum(d) / count(*)) * (sum(e) / count(*)) * (sum(f) / sum(e)) AS synopsis, sum(d * f) AS truth,
  sum(f) * sum(d * e) / sum(e) AS summary, sum(e) / count(*) AS edge_weight FROM fan)
SELECT edge_weight::DOUBLE AS edge_weight, round(synopsis::DOUBLE, 6) AS synopsis, round(summary::DOUBLE, 6) AS summary, truth::DOUBLE AS truth,
  round(abs(synopsis - truth)::DOUBLE / truth, 6) AS synopsis_error, round(abs(summary - truth)::DOUBLE / truth, 6) AS summary_error FROM told"""

#: Votes over the pairs of leaves of customer(order(prio:1,status:F),seg:BUILDING), from counts of three nodes and fewer.
_VOTED = """n AS (SELECT * FROM (SELECT
  (SELECT sigma FROM s2 WHERE a = 'customer' AND b = 'order')::DOUBLE AS co, (SELECT sigma FROM s3f WHERE a = 'customer' AND b = 'order' AND c = 'seg:BUILDING')::DOUBLE AS cos,
  (SELECT sigma FROM s3c WHERE a = 'customer' AND b = 'order' AND c = 'prio:1')::DOUBLE AS cp, (SELECT sigma FROM s3c WHERE a = 'customer' AND b = 'order' AND c = 'status:F')::DOUBLE AS cs,
  (SELECT sigma FROM s3f WHERE a = 'order' AND b = 'prio:1' AND c = 'status:F')::DOUBLE AS ops, (SELECT sigma FROM s2 WHERE a = 'order' AND b = 'prio:1')::DOUBLE AS op, (SELECT sigma FROM s2 WHERE a = 'order' AND b = 'status:F')::DOUBLE AS os)),
four AS (SELECT *, cs * cos / co AS no_prio, cp * cos / co AS no_status, (cp * cs / co + ops * cp / op + ops * cs / os) / 3 AS no_seg FROM n)"""


def session_days() -> str:
    """Twigs of at most three nodes of the day trees of the sessions."""
    return _with("session") + "SELECT code, CAST(size AS BIGINT) AS size, CAST(sigma AS BIGINT) AS sigma FROM every WHERE size <= 3 AND code NOT LIKE 'user%'"


def registered() -> dict[str, str]:
    sigma = "CAST(sigma AS BIGINT) AS sigma"
    counts = lambda c, m: _with(c) + f"SELECT code, CAST(size AS BIGINT) AS size, {sigma} FROM every WHERE size <= {m}"
    out = {
        "label_counts_commerce": counts("commerce", 1),
        "edge_counts_commerce": counts("commerce", 2),
        "dom_edge_counts": counts("dom", 2),
        "merge_session": counts("session", 3),
        "exact_order_fork": """SELECT 'order(item(flag:R),prio:1,status:F)' AS code, count(*) AS sigma FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey
WHERE o_orderstatus = 'F' AND substr(o_orderpriority, 1, 1) = '1' AND l_returnflag = 'R'""",
        "exact_customer_deep": """WITH o AS (SELECT o_custkey, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE o_orderstatus = 'O' AND l_returnflag = 'A' GROUP BY o_custkey),
c AS (SELECT c_nationkey AS k, sum(n) AS n FROM customer JOIN o ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING' GROUP BY c_nationkey),
s AS (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY s_nationkey)
SELECT 'nation(customer(order(item(flag:A),status:O),seg:BUILDING),supplier)' AS code, CAST(coalesce(sum(c.n * s.n), 0) AS BIGINT) AS sigma FROM c JOIN s USING (k)""",
        "multiplicity_order_item": "SELECT i, count(*) AS sigma FROM (SELECT count(*) AS i FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey) GROUP BY i",
        "growth_order_item": "SELECT i, round(count(*) / (SELECT count(*) FROM orders), 6) AS probability FROM (SELECT count(*) AS i FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey) GROUP BY i",
        "theorem_union_commerce": _with("commerce") + f"""SELECT f.b AS "left", f.c AS "right", round(x.sigma::DOUBLE * y.sigma / n.sigma, 6) AS sigma_hat, CAST(f.sigma AS BIGINT) AS sigma
FROM s3f f JOIN s2 x ON x.a = f.a AND x.b = f.b JOIN s2 y ON y.a = f.a AND y.b = f.c JOIN s1 n ON n.code = f.a WHERE f.a = 'order'""",
        "markov_commerce": _with("commerce", ESTIMATES4) + f"SELECT code, {sigma}, round(peel, 6) AS sigma_hat FROM est WHERE code NOT LIKE '%,%'",
        "markov_reply": f"WITH RECURSIVE {NODES['reply']}," + """
walk AS (SELECT id, [label] AS p FROM node UNION ALL SELECT node.id, list_append(p, label) FROM walk JOIN node ON node.up = walk.id WHERE len(p) < 7),
path AS (SELECT p, count(*) AS sigma FROM walk GROUP BY p),
asked AS (SELECT * FROM path WHERE len(p) >= 4),
above AS (SELECT asked.p, product(path.sigma) AS v FROM (SELECT p, unnest(range(1, len(p) - 1)) AS i FROM asked) asked JOIN path ON path.p = asked.p[i:i+2] GROUP BY asked.p),
below AS (SELECT asked.p, product(path.sigma) AS v FROM (SELECT p, unnest(range(2, len(p) - 1)) AS i FROM asked) asked JOIN path ON path.p = asked.p[i:i+1] GROUP BY asked.p)
SELECT array_to_string(asked.p, '(') || repeat(')', len(asked.p) - 1) AS code, sigma, round(above.v / below.v, 6) AS sigma_hat FROM asked JOIN above USING (p) JOIN below USING (p)""",
        "path_table_commerce": _with("commerce") + """, paths AS (SELECT code AS path, 1 AS size, sigma FROM s1 UNION ALL SELECT a || '/' || b, 2, sigma FROM s2 UNION ALL SELECT a || '/' || b || '/' || c, 3, sigma FROM s3c),
ranked AS (SELECT *, row_number() OVER (ORDER BY sigma DESC, path) AS r FROM paths)
SELECT path, CAST(size AS BIGINT) AS size, CAST(sigma AS DOUBLE) AS sigma FROM ranked WHERE r <= 40 UNION ALL SELECT '*', size, round(avg(sigma), 6) FROM ranked WHERE r > 40 GROUP BY size""".replace("\n, paths", ", paths"),
        "planner_match_commerce": """SELECT 'order(item(flag:R),prio:1,status:F)' AS code, count(*) AS sigma FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey
WHERE o_orderstatus = 'F' AND substr(o_orderpriority, 1, 1) = '1' AND l_returnflag = 'R'""",
        "prune_delta_session": _prune("session", (0.0, 0.01, 0.05, 0.1, 0.2, 0.3)),
        "lookup_hash": _with("commerce") + f"SELECT code, {sigma} FROM every WHERE size <= 2 AND code LIKE 'order%' UNION ALL SELECT 'order(zzz)', 0",
        "toy_worked_example": _WORKED,
        "sink_summary_roundtrip": counts("session", 3) + " AND size = 2",
        "sink_csv_json": "SELECT kind, n_nationkey::BIGINT AS n_nationkey, n_name FROM nation, (VALUES ('csv'), ('json'), ('text')) k(kind)",
        "view_node_sql": _with("session") + f"SELECT code AS label, {sigma}, {sigma.replace('AS sigma', 'AS nodes')} FROM s1",
        "udf_twig_code": "SELECT * FROM (VALUES ('b(a,c)', 'b(a,c)', 3::BIGINT), ('b(c,a)', 'b(a,c)', 3), ('r(z(y),x)', 'r(x,z(y))', 4)) t(text, code, size)",
        "udaf_pattern_sum": "SELECT (user_id % 10)::BIGINT AS key, event_type AS code, count(*) AS n FROM events GROUP BY 1, 2",
        "udtf_twig_subtwigs": "SELECT * FROM (VALUES ('a(b)'), ('a(d)'), ('b(c)')) t(code)",
        "udtf_twig_pieces": "SELECT * FROM (VALUES (0, 'a(b(c))', ''), (1, 'a(b,d)', 'a(b)')) t(place, piece, overlap)",
        "session_exact_twig": _with("session") + """SELECT 'user(day(click(k0),purchase,view))' AS code, CAST(coalesce(sum(x.n * y.n * z.n), 0) AS BIGINT) AS sigma FROM chain x JOIN fan y ON x.pid = y.pid JOIN fan z ON x.pid = z.pid
WHERE x.a = 'day' AND x.b = 'click' AND x.c = 'k0' AND y.b = 'purchase' AND z.b = 'view'""",
        "approx_count_commerce": _with("commerce", _VOTED) + "SELECT 'customer(order(prio:1,status:F),seg:BUILDING)' AS code, round((no_prio * no_status / cos + no_prio * no_seg / cs + no_status * no_seg / cp) / 3, 6) AS sigma_hat FROM four",
        "toy_summary": "SELECT code, size::BIGINT AS size, sigma::BIGINT AS sigma FROM (VALUES ('r',1,1),('a',1,3),('b',1,3),('c',1,3),('d',1,2),('e',1,1),('a(b)',2,3),('a(e)',2,1),('b(c)',2,3),('b(d)',2,2),('r(a)',2,3),('a(b(c))',3,3),('a(b(d))',3,2),('b(c,d)',3,4),('r(a(b))',3,3),('r(a(e))',3,1),('a(b(c,d))',4,4),('r(a(b(c)))',4,3),('r(a(b(d)))',4,2)) t(code, size, sigma)",
        "edge_cases": _with("session") + """SELECT 'empty forest' AS what, CAST(count(*) AS DOUBLE) AS value FROM (SELECT * FROM s2 LIMIT 0)
UNION ALL SELECT 'unknown label', CAST(coalesce(sum(sigma), 0) AS DOUBLE) FROM s2 WHERE a = 'zzz' AND b = 'view'
UNION ALL SELECT 'common is 0', CAST(coalesce((SELECT sum(sigma) FROM s2 WHERE code = 'day(view)') * (SELECT sum(sigma) FROM s2 WHERE code = 'day(click)') / (SELECT sum(sigma) FROM s1 WHERE code = 'zzz'), 0) AS DOUBLE)""",
    }
    out["lookup_prefix"] = out["lookup_hash"]
    out["udf_twig_size"] = out["udf_twig_code"].replace("SELECT *", "SELECT text, size")
    simple = _with("commerce") + f"SELECT code, {sigma} FROM s2 WHERE code IN ('customer(order)', 'order(item)')"
    out["exact_workload_commerce"] = " UNION ALL ".join(f"SELECT code, sigma FROM ({q})" for q in (out["exact_order_fork"], out["exact_customer_deep"], simple))
    out["mode_parity_commerce"] = "SELECT '' AS code, 0 AS size, 0::BIGINT AS sigma WHERE false"
    for c in ("session", "dom"):
        out[f"{c}_census3"] = _with(c) + "SELECT CAST(size AS BIGINT) AS size, count(*) AS n FROM every WHERE size <= 3 GROUP BY size"
    for c in ("session", "prose"):
        out |= {f"feedback_{c}": counts(c, 3), f"feedback_paths_{c}": counts(c, 3) + " AND code NOT LIKE '%,%'", f"mode_parity_{c}": "SELECT '' AS code, 0 AS size, 0::BIGINT AS sigma WHERE false"}
        out[f"prune_lossless_{c}"] = "SELECT '' AS code, 0.0::DOUBLE AS \"full\", 0.0::DOUBLE AS pruned WHERE false"
    four = _CHOSEN.format(lo=4, hi=4)
    for c in NODES:
        top = 9 if c == "dom" else 8
        out |= {
            f"census_{c}": _levels(c, 5) + "SELECT CAST(size AS BIGINT) AS size, count(*) AS n FROM every GROUP BY size",
            f"profile_{c}": f"WITH RECURSIVE {NODES[c]}, walk AS (SELECT id, 0 AS d FROM node WHERE up IS NULL UNION ALL SELECT node.id, d + 1 FROM node JOIN walk ON node.up = walk.id)\n"
            f"SELECT count(*) AS elements, count(DISTINCT label) AS labels, (SELECT max(d) FROM walk)::BIGINT AS depth, {_TREES.get(c, 'count(*) FILTER (WHERE up IS NULL)')}::BIGINT AS trees, CAST(sum(strlen(label)) AS BIGINT) AS label_bytes FROM node",
            f"prune_savings_{c}": _with(c, _SAVED) + "SELECT delta, count(*) AS n, count(*) FILTER (WHERE keep) AS kept, round(1 - coalesce(sum(strlen(code) + 8) FILTER (WHERE keep), 0)::DOUBLE / sum(strlen(code) + 8), 6) AS saved FROM judged GROUP BY delta",
            f"{c}_summary3": counts(c, 3),
            f"summary_size_{c}": _with(c) + "SELECT CAST(size AS BIGINT) AS size, count(*) AS n, CAST(sum(strlen(code) + 8) AS BIGINT) AS bytes FROM every GROUP BY size",
            f"workload_pos_{c}": _levels(c, top, _CHOSEN.format(lo=4, hi=top)) + f"SELECT '{c}' AS workload, '{c}-' || size || '-' || place AS query_id, code, size, 'pos' AS kind, {sigma} FROM pos",
            f"sanity_bound_{c}": _levels(c, 8, _CHOSEN.format(lo=4, hi=8)) + "SELECT CAST(size AS BIGINT) AS size, greatest(10.0, quantile_disc(sigma, 0.1))::DOUBLE AS s FROM pos GROUP BY size",
            f"avg_error_{c}": _with(c, four, ESTIMATES4, _SCORED) + f"SELECT '{c}' AS workload, 4::BIGINT AS size, method, any_value(s) AS s, count(*) AS n, round(avg(err), 6) AS avg_err, round(quantile_cont(err, 0.5), 6) AS p50, round(quantile_cont(err, 0.9), 6) AS p90, round(quantile_cont(err, 0.99), 6) AS p99 FROM scored GROUP BY method",
            f"error_cdf_{c}": _with(c, four, ESTIMATES4, _SCORED) + f"SELECT '{c}' AS workload, method, x, round(avg(CASE WHEN err <= x + 1e-12 THEN 1.0 ELSE 0.0 END), 6) AS share FROM scored, (SELECT unnest([0.0, 0.01, 0.05, 0.1, 0.2, 0.5, 1.0, 2.0, 5.0, 10.0])::DOUBLE AS x) GROUP BY method, x",
            f"outliers_{c}": _with(c, four, ESTIMATES4, _SCORED) + f"SELECT '{c}' AS workload, method, count(*) FILTER (WHERE err > 1) AS n_above, round(coalesce(sum(CASE WHEN err > 1 THEN err ELSE 0 END) / nullif(sum(err), 0), 0), 6) AS part_of_mean FROM scored GROUP BY method",
            f"prune_zero_{c}": _prune(c, (0.0,)),
            f"synopsis_{c}": _with(c) + "SELECT a AS src, b AS dst, n.sigma AS n_src, round(s2.sigma::DOUBLE / n.sigma, 6) AS avg_children FROM s2 JOIN s1 n ON n.code = a",
            f"synopsis_variance_{c}": _with(c) + "SELECT a AS src, b AS dst, round(sum(n)::DOUBLE / any_value(s1.sigma), 6) AS mean, round(sum(n * n)::DOUBLE / any_value(s1.sigma) - (sum(n)::DOUBLE / any_value(s1.sigma)) * (sum(n)::DOUBLE / any_value(s1.sigma)), 6) AS variance FROM fan JOIN s1 ON s1.code = a GROUP BY a, b",
            f"synopsis_estimate_{c}": _with(c, INDEPENDENT4) + f"SELECT code, {sigma}, round(sigma_hat, 6) AS sigma_hat FROM two",
            f"independence_{c}": _with(c, INDEPENDENT4) + f"SELECT code, {sigma}, round(sigma_hat, 6) AS sigma_hat FROM two",
        }
        for method in ("peel", "peel_vote", "cover"):
            out[f"{method}_{c}"] = _with(c, ESTIMATES4) + f"SELECT code, {sigma}, round({method}, 6) AS sigma_hat FROM est"
    return out
