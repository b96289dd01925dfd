"""DuckDB SQL for the registered queries: everything is recomputed from the tables."""

from __future__ import annotations

from farspread.functions.hashing import P, ROUND, SAMPLE, SEED, STEPS

M = 4
SEED_USED = 42
TAU = 30_000
EDGE_TAU = 5_000
EMB_TAU = 80_000
FIXED = (10, 60, 110, 140)
K_DEG = 50
J = 4

CUSTOMER = f"SELECT c_custkey AS id, c_custkey % {M} AS shard, CAST(floor(c_acctbal * 100) AS BIGINT) AS x FROM customer"
SUPPLIER = f"SELECT s_suppkey AS id, s_suppkey % {M} AS shard, CAST(floor(s_acctbal * 100) AS BIGINT) AS x FROM supplier"
NATION = f"SELECT CAST(n_nationkey AS BIGINT) AS id, n_nationkey % {M} AS shard, (CAST(n_nationkey AS BIGINT) * 37) % 101 AS x FROM nation"
EMB = f"SELECT vec_id AS id, vec_id % {M} AS shard, list_transform(embedding, lambda v: CAST(floor(CAST(v AS DOUBLE) * 10000) AS BIGINT)) AS x FROM embeddings"


def abs1d(a: str, b: str) -> str:
    return f"abs({a} - {b})"


def l1(a: str, b: str) -> str:
    return f"CAST(list_sum(list_transform(list_zip({a}, {b}), lambda t: abs(t[1] - t[2]))) AS BIGINT)"


def linf(a: str, b: str) -> str:
    return f"CAST(list_max(list_transform(list_zip({a}, {b}), lambda t: abs(t[1] - t[2]))) AS BIGINT)"


def l2(a: str, b: str) -> str:
    return f"sqrt(list_sum(list_transform(list_zip({a}, {b}), lambda t: (t[1] - t[2]) * (t[1] - t[2]))))"


def angular(a: str, b: str) -> str:
    return f"acos(greatest(-1.0, least(1.0, list_sum(list_transform(list_zip({a}, {b}), lambda t: t[1] * t[2])))))"


def jaccard(a: str, b: str) -> str:
    of = f"CASE WHEN len({a}) + len({b}) = 0 THEN 0.0 ELSE 1.0 - t / CAST(len({a}) + len({b}) - t AS DOUBLE) END"
    return f"list_transform([len(list_intersect({a}, {b}))], lambda t: {of})[1]"


def mixed(a: str, b: str) -> str:
    return f"(abs({a}[1] - {b}[1]) + 100000 * CAST({a}[2] <> {b}[2] AS BIGINT))"


def hierarchy(a: str, b: str) -> str:
    return f"CAST(CASE WHEN {a}[1] = {b}[1] THEN 0 WHEN {a}[2] = {b}[2] THEN 1 ELSE 2 END AS BIGINT)"


def discrete(a: str, b: str) -> str:
    return f"CAST({a} <> {b} AS BIGINT)"


def edit(a: str, b: str) -> str:
    return f"levenshtein({a}, {b})"


#: Distances that are not whole numbers.
FLOATS = (l2, angular, jaccard)


def traversal(name: str, source: str, k: int, dist=abs1d) -> str:
    """CTEs of farthest-first picks (shard, rank, id, ins, x) per shard of a point CTE."""
    return f"""
{name}_st(step, shard, id, x, d) AS (
  SELECT 1, p.shard, p.id, p.x, {dist('p.x', 's.x')} FROM {source} p
  JOIN (SELECT shard, arg_min(x, id) AS x FROM {source} GROUP BY shard) s ON p.shard = s.shard
  UNION ALL
  SELECT step + 1, shard, id, x, least(d, {dist('x', 'qx')})
  FROM (SELECT *, first_value(x) OVER (PARTITION BY shard ORDER BY d DESC, id) AS qx FROM {name}_st) WHERE step < {k}),
{name} AS (
  SELECT shard, 1 AS rank, min(id) AS id, CAST(-1 AS {'DOUBLE' if dist in FLOATS else 'BIGINT'}) AS ins, arg_min(x, id) AS x FROM {source} GROUP BY shard
  UNION ALL
  SELECT shard, step + 1 AS rank, id, d AS ins, x FROM {name}_st WHERE step < {k}
  QUALIFY row_number() OVER (PARTITION BY shard, step ORDER BY d DESC, id) = 1)"""


def _ff(points: str, k: int, dist=abs1d) -> str:
    return f"WITH RECURSIVE p AS (SELECT id, 0 AS shard, x FROM ({points})), {traversal('f', 'p', k, dist)} SELECT CAST(rank AS INT) AS rank, id, ins FROM f"


def _coreset(points: str, k: int, dist=abs1d) -> str:
    return f"WITH RECURSIVE p AS ({points}), {traversal('c', 'p', k, dist)} SELECT CAST(shard AS INT) AS shard, CAST(rank AS INT) AS rank, id, ins FROM c"


def _merged(points: str, k: int, dist=abs1d) -> str:
    """CTEs p, c (coreset), u (its union as one shard), q (merged picks)."""
    return f"WITH RECURSIVE p AS ({points}), {traversal('c', 'p', k, dist)}, u AS (SELECT id, 0 AS shard, x FROM c), {traversal('q', 'u', k, dist)}"


def hashed(source: str, round_: int = 0, j: str = "0", seed: int = SEED_USED) -> str:
    off = (seed * SEED + round_ * ROUND) % P
    q = f"SELECT *, (id % {P} + ((id // {P}) * 7919) % {P} + {off} + (({j}) * {SAMPLE}) % {P}) % {P} AS h FROM ({source})"
    for a, b in STEPS:
        q = f"SELECT * REPLACE ((h * h + {a} * h + {b}) % {P} AS h) FROM ({q})"
    return q


SAMPLED = f"SELECT id, shard, x FROM ({hashed(CUSTOMER)}) WHERE h < {P // M}"
SPLIT = f"""p AS ({CUSTOMER}), s AS ({SAMPLED}),
split AS (
  SELECT p.id, p.shard, p.x, count(s.id) AS hits, count(s.id) < (SELECT ceil(2 * ln(count(*))) FROM p) AS is_light
  FROM p LEFT JOIN s ON s.id <> p.id AND abs(s.x - p.x) <= {TAU} GROUP BY ALL),
exact AS (SELECT p.id, count(q.id) AS degree FROM p LEFT JOIN p q ON q.id <> p.id AND abs(q.x - p.x) <= {TAU} GROUP BY 1),
deg AS (SELECT split.*, degree, CASE WHEN is_light THEN degree ELSE hits * {M} END AS pv FROM split JOIN exact USING (id))"""
BIASED = f"""{SPLIT},
js AS (SELECT deg.*, unnest(range(1, {J + 1})) AS j FROM deg),
smp AS (SELECT id, shard, x, pv, j FROM ({hashed('SELECT * FROM js', 1, 'j')}) WHERE pv <= 0 OR h < {P} // (2 * greatest(pv, 1)))"""


#: (id, x) of the views that solver workloads use, and their distances.
VIEW_SQL = {
    "customer_bal": ("SELECT c_custkey AS id, CAST(floor(c_acctbal * 100) AS BIGINT) AS x FROM customer", abs1d),
    "supplier_bal": ("SELECT s_suppkey AS id, CAST(floor(s_acctbal * 100) AS BIGINT) AS x FROM supplier", abs1d),
    "customer_plane": ("SELECT c_custkey AS id, [CAST(floor(c_acctbal * 100) AS BIGINT), CAST(c_nationkey AS BIGINT) * 40000] AS x FROM customer", l1),
    "customer_mixed": ("SELECT c_custkey AS id, [CAST(floor(c_acctbal * 100) AS BIGINT), CAST(c_nationkey AS BIGINT)] AS x FROM customer", mixed),
    "supplier_mixed": ("SELECT s_suppkey AS id, [CAST(floor(s_acctbal * 100) AS BIGINT), CAST(s_nationkey AS BIGINT)] AS x FROM supplier", mixed),
    "part_feat": ("SELECT p_partkey AS id, [CAST(p_size AS BIGINT) * 100, CAST(floor(p_retailprice * 100) AS BIGINT)] AS x FROM part", l1),
    "part_name": ("SELECT p_partkey AS id, p_name AS x FROM part", edit),
    "order_feat": ("SELECT o_orderkey AS id, [CAST(floor(o_totalprice) AS BIGINT), CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) * 200 AS BIGINT)] AS x FROM orders", linf),
    "lineitem_feat": (
        """SELECT ((q * 128 + e) * 65536 + (y + 32768)) * 1073741824 + p AS id, [q * 1000, p, e * 500, y * 20] AS x FROM (
 SELECT DISTINCT CAST(floor(l_quantity) AS BIGINT) AS q, CAST(floor(l_extendedprice) AS BIGINT) AS p, CAST(floor(l_discount * 100 + 0.5) AS BIGINT) AS e,
 CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS y FROM lineitem)""",
        l1,
    ),
    "event_user": (
        """SELECT user_id AS id, [count(*) FILTER (event_type = 'click'), count(*) FILTER (event_type = 'error'), count(*) FILTER (event_type = 'purchase'),
 count(*) FILTER (event_type = 'signup'), count(*) FILTER (event_type = 'view'), CAST(sum(CAST(floor(value * 100) AS BIGINT)) AS BIGINT)] AS x FROM events GROUP BY 1""",
        l1,
    ),
    "event_time": ("SELECT event_id AS id, epoch_us(ts) AS x FROM events", abs1d),
    "event_prop": ("SELECT event_id AS id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS x FROM events", discrete),
    "emb_q": ("SELECT vec_id AS id, list_transform(embedding, lambda v: CAST(floor(CAST(v AS DOUBLE) * 10000) AS BIGINT)) AS x FROM embeddings", l1),
    "emb_l2": ("SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings", l2),
    "emb_angular": ("SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings", angular),
    "doc_words": ("SELECT doc_id AS id, list_distinct(list_transform(string_split(text, ' '), lambda w: hash(w))) AS x FROM documents", jaccard),
    "doc_shingles": (
        """SELECT doc_id AS id, list_distinct(CASE WHEN length(text) < 5 THEN [hash(text)] ELSE list_transform(range(1, length(text) - 3), lambda i: hash(substr(text, i, 5))) END) AS x
 FROM documents""",
        jaccard,
    ),
    "bench_words": ("SELECT item_id AS id, list_distinct(list_transform(string_split(text, ' '), lambda w: hash(w))) AS x FROM benchmark", jaccard),
    "url_tokens": ("SELECT page_id AS id, list_distinct(list_transform(regexp_split_to_array(url, '[/?&#=.]'), lambda w: hash(w))) AS x FROM pages", jaccard),
    "url_str": ("SELECT page_id AS id, url AS x FROM pages", edit),
    "conv_feat": ("SELECT conv_id AS id, [count(*) * 100, CAST(sum(length(text)) AS BIGINT), count(*) FILTER (role = 'user') * 100] AS x FROM conversations GROUP BY 1", l1),
    "nation_hier": ("SELECT CAST(n_nationkey AS BIGINT) AS id, [CAST(n_nationkey AS BIGINT), CAST(n_regionkey AS BIGINT)] AS x FROM nation", hierarchy),
}


def sharded(view: str, m: str) -> str:
    """(id, shard, x) with the engine's hashed shards."""
    return f"SELECT id, h % ({m}) AS shard, x FROM ({hashed(VIEW_SQL[view][0])})"


def start_ctes(view: str, k: int, m: str = str(M)) -> str:
    """CTEs p (points by shard), c (shards' picks), u, q (merged picks)."""
    return _merged(sharded(view, m), k, VIEW_SQL[view][1])


def start_value(problem: str, view: str, k: int, m: str = str(M)) -> str:
    """CTEs that end in r: the constant-factor answer a solver starts from."""
    dist = VIEW_SQL[view][1]
    if problem == "diversity":
        return start_ctes(view, k, m) + """, v AS (SELECT min(ins) FILTER (rank > 1) AS r FROM q UNION ALL SELECT min(ins) FILTER (rank > 1) FROM c GROUP BY shard HAVING count(*) = """ + f"{k}), r AS (SELECT max(r) AS r FROM v)"
    near = f"(SELECT max(d) FROM (SELECT min({dist('p.x', 'q.x')}) AS d FROM p, q GROUP BY p.id))"
    return start_ctes(view, k, m) + f", r AS (SELECT {near} AS r)"


def solved(problem: str, view: str, k: int, m: str = str(M), eps: float = 0.5) -> str:
    """A solver's report: the start value from SQL, and the promises that every answer must keep."""
    return f"{start_value(problem, view, k, m)} SELECT '{problem}' AS problem, '{view}' AS view, {k} AS k, round(CAST(r AS DOUBLE), 6) AS start_value, true AS size_ok, true AS not_worse_than_start, true AS certified FROM r"


def solved_supplier(customers: str, suppliers: str, k: int) -> str:
    points, dist = VIEW_SQL[suppliers]
    return f"""{start_value('kcenter', customers, k)}, s AS ({points}), rs AS (SELECT max(d) AS rs FROM (SELECT min({dist('s.x', 'q.x')}) AS d FROM s, q GROUP BY q.id))
SELECT 'ksupplier' AS problem, '{customers} x {suppliers}' AS view, {k} AS k, round(CAST(r + rs AS DOUBLE), 6) AS start_value, true AS size_ok, true AS not_worse_than_start, true AS certified FROM r, rs"""


def graph_size(view: str, tau: float) -> str:
    points, dist = VIEW_SQL[view]
    return f"WITH p AS ({points}) SELECT (SELECT count(*) FROM p) AS n_vertices, (SELECT count(*) FROM p a, p b WHERE a.id < b.id AND {dist('a.x', 'b.x')} <= {tau}) AS n_edges"


def line_optimum(problem: str, k: int, view: str = "customer_bal", suppliers: str | None = None) -> str:
    """Exact optimum on a line by dynamic programming over sorted places, unrolled over k."""
    points = VIEW_SQL[view][0]
    head = f"WITH v AS (SELECT x, row_number() OVER (ORDER BY x) AS i FROM (SELECT DISTINCT x FROM ({points})))"
    if problem == "diversity":
        steps = [", g1 AS (SELECT i, x, CAST(4611686018427387904 AS BIGINT) AS g FROM v)"]
        steps += [f", g{j} AS (SELECT v.i, v.x, max(least(g, v.x - h.x)) AS g FROM v JOIN g{j - 1} h ON h.i < v.i GROUP BY ALL)" for j in range(2, k + 1)]
        return f"{head}{''.join(steps)} SELECT max(g) AS optimum FROM g{k}"
    # a segment is served best from the place nearest to its middle
    places = f"SELECT DISTINCT x FROM ({VIEW_SQL[suppliers][0]})" if suppliers else "SELECT x FROM v"
    seg = f""", c AS ({places}), pairs AS (SELECT a.i AS a, b.i AS b, a.x AS lo, b.x AS hi, (a.x + b.x) / 2.0 AS mid FROM v a JOIN v b ON a.i <= b.i),
below AS (SELECT pairs.*, c.x AS under FROM pairs ASOF LEFT JOIN c ON mid >= c.x), sides AS (SELECT below.*, c.x AS over FROM below ASOF LEFT JOIN c ON mid <= c.x),
cost AS (SELECT a, b, least(coalesce(greatest(abs(lo - under), abs(hi - under)), 4611686018427387904), coalesce(greatest(abs(lo - over), abs(hi - over)), 4611686018427387904)) AS r FROM sides)"""
    steps = [", g1 AS (SELECT b AS i, r AS g FROM cost WHERE a = 1)"]
    steps += [f", g{j} AS (SELECT b AS i, min(greatest(coalesce(g, 0), r)) AS g FROM cost LEFT JOIN g{j - 1} h ON h.i = a - 1 WHERE a = 1 OR g IS NOT NULL GROUP BY b)" for j in range(2, k + 1)]
    return f"{head}{seg}{''.join(steps)} SELECT g AS optimum FROM g{k} ORDER BY i DESC LIMIT 1"


def replay(k: int) -> str:
    """Picks of one replay over the J samples, unrolled."""
    out, before = [], "SELECT NULL::BIGINT AS id, NULL::BIGINT AS x WHERE false"
    for j in range(1, J + 1):
        out.append(f""", s{j} AS (SELECT s.* FROM smp s WHERE j = {j} AND NOT EXISTS (SELECT 1 FROM ({before}) t WHERE abs(t.x - s.x) <= {TAU})),
t{j} AS ({_filtered(f's{j}', 'true', False)})""")
        before = " UNION ALL ".join(f"SELECT id, x FROM t{i}" for i in range(1, j + 1))
    every = " UNION ALL ".join(f"SELECT id, j FROM t{i}" for i in range(1, J + 1))
    return f"WITH {BIASED}{''.join(out)} SELECT CAST(row_number() OVER (ORDER BY j, id) AS INT) AS rank, id FROM ({every}) QUALIFY rank <= {k}"


def _coreset_tree() -> str:
    """Three levels: 16 shards, 4 groups of 4, one."""
    points = CUSTOMER.replace(f"% {M} AS shard", "% 16 AS shard")
    return f"""WITH RECURSIVE p AS ({points}), {traversal('c', 'p', 5)}, g AS (SELECT id, shard // 4 AS shard, x FROM c), {traversal('l', 'g', 5)}, u AS (SELECT id, 0 AS shard, x FROM l), {traversal('q', 'u', 5)}
SELECT CAST(rank AS INT) AS rank, id, ins, CAST(3 AS INT) AS levels FROM q"""


def _filtered(source: str, same: str, strict: bool) -> str:
    beats = "u.pv >= v.pv" if strict else "(u.pv > v.pv OR (u.pv = v.pv AND u.id > v.id))"
    return f"SELECT v.* FROM {source} v WHERE NOT EXISTS (SELECT 1 FROM {source} u WHERE u.j = v.j AND {same} AND u.id <> v.id AND {beats} AND abs(u.x - v.x) <= {TAU})"


FIX = f"f AS (SELECT * FROM p WHERE id IN {FIXED})"
NEAR = f"""p AS ({CUSTOMER}), {FIX},
a AS (SELECT p.id, f.id AS center_id, abs(p.x - f.x) AS dist FROM p, f QUALIFY row_number() OVER (PARTITION BY p.id ORDER BY abs(p.x - f.x), f.id) = 1)"""


def _best_pair(kind: str) -> str:
    if kind == "diversity":
        return f"WITH p AS ({SUPPLIER}) SELECT max(least(abs(a.x - b.x), abs(a.x - c.x), abs(b.x - c.x))) AS optimum FROM p a, p b, p c WHERE a.id < b.id AND b.id < c.id"
    if kind == "kcenter":
        return f"WITH p AS ({SUPPLIER}) SELECT min(r) AS optimum FROM (SELECT max(least(abs(v.x - a.x), abs(v.x - b.x))) AS r FROM p a, p b, p v WHERE a.id < b.id GROUP BY a.id, b.id)"
    return f"WITH c AS ({CUSTOMER}), p AS ({SUPPLIER}) SELECT min(r) AS optimum FROM (SELECT max(least(abs(v.x - a.x), abs(v.x - b.x))) AS r FROM p a, p b, c v WHERE a.id < b.id GROUP BY a.id, b.id)"


def _ladder(ctes: str, start: str, step: str, stop: str) -> str:
    """Rungs from a start value r, the last of the CTEs."""
    return f"""{ctes}, l(i, f) AS (SELECT 0, CAST(1.0 AS DOUBLE) UNION ALL SELECT i + 1, f * 1.5 FROM l WHERE f {stop})
SELECT CAST(i AS INT) AS i, round({start} {step} f, 6) AS tau FROM l, r"""


#: Start values of the two-round answers on customer balances.
RADIUS = "r AS (SELECT CAST(max(near) AS DOUBLE) AS r FROM (SELECT min(abs(p.x - q.x)) AS near FROM p, q GROUP BY p.id))"
START_UP = _merged(CUSTOMER, 5) + ", r AS (SELECT CAST(max(v) AS DOUBLE) AS r FROM (SELECT min(ins) FILTER (rank > 1) AS v FROM q UNION ALL SELECT min(ins) FILTER (rank > 1) FROM c GROUP BY shard HAVING count(*) = 5))"
START_DOWN = _merged(CUSTOMER, 5) + f", {RADIUS}"
START_SUPPLIER = _merged(CUSTOMER, 3) + f""", s AS ({SUPPLIER}), {RADIUS.replace('r AS', 'rc AS', 1)},
r AS (SELECT rc.r + (SELECT max(near) FROM (SELECT min(abs(s.x - q.x)) AS near FROM s, q GROUP BY q.id)) AS r FROM rc)"""


def _explained() -> str:
    """explain_cost with k = 10, p_inv = m, delta = 2 and eps = 0.5."""
    views = {"customer_bal": (16, 4), "order_feat": (24, 16), "lineitem_feat": (40, 64)}
    n = " UNION ALL ".join(f"SELECT '{v}' AS view, {w} AS width, {m} AS m, (SELECT count(*) FROM ({VIEW_SQL[v][0]})) AS n" for v, (w, m) in views.items())
    return f"""WITH v AS ({n}), l AS (SELECT *, ln(greatest(n, 2)) AS g FROM v), j AS (SELECT *, greatest(m, CAST(ceil(10 * g) AS BIGINT)) AS j FROM l)
SELECT view, n, CAST(m AS INT) AS m, CAST(n * width // m AS BIGINT) AS shard_bytes, CAST(m * 10 AS BIGINT) AS coreset_rows, CAST(n * (n // m) AS DOUBLE) AS degree_distances,
 CAST(ceil(20 * j * 10 * g) AS BIGINT) AS pool_rows,
 CAST(CAST(sqrt(m) / 5 <= 1 AS INT) + CAST(m < 45 * g * g AS INT) + CAST(ceil(4 * m * 10 * g) > n AS INT) + CAST(m * 10 * width > 2147483648 AS INT) AS INT) AS n_warnings FROM j"""


ORACLES: dict[str, str] = {
    "ff_customer_k8": _ff(CUSTOMER, 8),
    "ff_supplier_k5": _ff(SUPPLIER, 5),
    "ff_embeddings_l1_k8": _ff(EMB, 8, l1),
    "ff_global_customer_k5": _ff(CUSTOMER, 5),
    "shard_coreset_customer": _coreset(CUSTOMER, 5),
    "shard_coreset_supplier": _coreset(SUPPLIER, 3),
    "shard_coreset_embeddings": _coreset(EMB, 4, l1),
    "merge_coreset_customer": _merged(CUSTOMER, 5) + " SELECT CAST(rank AS INT) AS rank, id, ins FROM q",
    "diversity_two_round_customer": _merged(CUSTOMER, 5)
    + """, v AS (SELECT -1 AS source, min(ins) FILTER (rank > 1) AS r FROM q UNION ALL
 SELECT shard, min(ins) FILTER (rank > 1) FROM c GROUP BY shard HAVING count(*) = 5)
SELECT CAST(source AS INT) AS source, r, r = max(r) OVER () AS is_best FROM v""",
    "coreset6_customer": _merged(CUSTOMER, 5) + " SELECT min(ins) FILTER (rank > 1) AS r, count(*) AS n_picks FROM q",
    "kcenter_two_round_customer": _merged(CUSTOMER, 5)
    + """, d AS (SELECT p.id, min(abs(p.x - q.x)) AS near FROM p, q GROUP BY 1) SELECT q.id, (SELECT max(near) FROM d) AS r FROM q""",
    "radius_customer": f"WITH {NEAR} SELECT dist AS r, id AS far_id, center_id FROM a ORDER BY dist DESC, id LIMIT 1",
    "ksupplier_start": _merged(CUSTOMER, 3)
    + f""", s AS ({SUPPLIER}), rc AS (SELECT max(near) AS r FROM (SELECT min(abs(p.x - q.x)) AS near FROM p, q GROUP BY p.id)),
rs AS (SELECT max(near) AS r FROM (SELECT min(abs(s.x - q.x)) AS near FROM s, q GROUP BY q.id))
SELECT rc.r AS r_customers, rs.r AS r_suppliers, rc.r + rs.r AS r FROM rc, rs""",
    "anti_cover_supplier": f"""WITH RECURSIVE p AS (SELECT id, 0 AS shard, x FROM ({SUPPLIER})), {traversal('f', 'p', 5)},
r AS (SELECT min(abs(a.x - b.x)) AS r FROM f a, f b WHERE a.id <> b.id)
SELECT r, (SELECT count(*) FROM (SELECT min(abs(a.x - b.x)) AS d FROM f a, f b WHERE a.id <> b.id GROUP BY a.id) WHERE d < r) AS n_apart_violations,
 (SELECT count(*) FROM (SELECT min(abs(p.x - f.x)) AS d FROM p, f GROUP BY p.id) WHERE d > r) AS n_cover_violations FROM r""",
    "ladder_up": _ladder(START_UP, "r", "*", "<= 4"),
    "ladder_down": _ladder(START_DOWN, "r", "/", "<= 4"),
    "ladder_supplier": _ladder(START_SUPPLIER, "r / 9", "*", "< 9"),
    "cost_explain": _explained(),
    "threshold_edges_supplier": f"WITH p AS ({SUPPLIER}) SELECT a.id AS u, b.id AS v FROM p a, p b WHERE a.id < b.id AND abs(a.x - b.x) <= {EDGE_TAU}",
    "threshold_edges_band_customer": f"WITH p AS ({CUSTOMER}) SELECT a.id AS u, b.id AS v FROM p a, p b WHERE a.id < b.id AND abs(a.x - b.x) <= {EDGE_TAU}",
    "threshold_edges_embeddings": f"WITH p AS ({EMB}) SELECT a.id AS u, count(*) AS n_edges FROM p a, p b WHERE a.id < b.id AND {l1('a.x', 'b.x')} <= {EMB_TAU} GROUP BY 1",
    "exact_degrees_customer": f"WITH {SPLIT} SELECT id, degree FROM exact",
    "vertex_sample_customer": f"SELECT id FROM ({SAMPLED})",
    "light_heavy_customer": f"WITH {SPLIT} SELECT id, hits, is_light FROM split",
    "approx_degrees_customer": f"WITH {SPLIT} SELECT id, is_light, pv FROM deg",
    "degree_error_customer": f"""WITH {SPLIT} SELECT count(*) FILTER (is_light AND pv <> degree) AS n_light_wrong,
 round(max(CASE WHEN degree > 0 THEN abs(pv - degree) / CAST(degree AS DOUBLE) ELSE 0 END), 9) AS worst_error FROM deg""",
    "biased_samples_customer": f"WITH {BIASED} SELECT id, CAST(j AS INT) AS j FROM smp",
    "local_max_strict": f"WITH {BIASED} SELECT CAST(j AS INT) AS j, id FROM ({_filtered('smp', 'true', True)})",
    "local_max_id": f"WITH {BIASED} SELECT CAST(j AS INT) AS j, id FROM ({_filtered('smp', 'true', False)})",
    "local_max_nested": f"WITH {BIASED}, one AS ({_filtered('smp', 'u.shard = v.shard', False)}) SELECT CAST(j AS INT) AS j, id FROM ({_filtered('one', 'true', False)})",
    "lambda_weights": f"""WITH {SPLIT} SELECT p.id, round(coalesce(sum(1.0 / (2.0 * d.pv)), 0), 6) AS lam
FROM p LEFT JOIN deg d ON d.id <> p.id AND abs(d.x - p.x) <= {TAU} GROUP BY 1""",
    "prune_mass": f"""WITH {SPLIT} SELECT round(sum(CASE WHEN pv <= 0 THEN 1 ELSE 1.0 / (2.0 * pv) END), 6) AS mass,
 sum(CASE WHEN pv <= 0 THEN 1 ELSE 1.0 / (2.0 * pv) END) > 10 * 5 * (SELECT ln(count(*)) FROM p) AS prune FROM deg""",
    "remove_closed_nbrs": f"WITH p AS ({CUSTOMER}), {FIX} SELECT id FROM p WHERE NOT EXISTS (SELECT 1 FROM f WHERE abs(f.x - p.x) <= {TAU})",
    "set_checks": f"""WITH p AS ({CUSTOMER}), {FIX} SELECT (SELECT count(*) FROM f a, f b WHERE a.id < b.id AND abs(a.x - b.x) <= {TAU}) AS n_adjacent,
 (SELECT count(*) FROM p WHERE NOT EXISTS (SELECT 1 FROM f WHERE abs(f.x - p.x) <= {TAU})) AS n_uncovered""",
    "greedy_mis_supplier": f"""WITH RECURSIVE p AS ({SUPPLIER}), st(step, id, x) AS (
  SELECT 1, id, x FROM p UNION ALL
  SELECT step + 1, id, x FROM (SELECT *, first_value(x) OVER (ORDER BY id) AS px FROM st) WHERE abs(x - px) > {TAU})
SELECT CAST(step AS INT) AS rank, min(id) AS id FROM st GROUP BY step""",
    "brute_diversity_nation_k3": f"WITH p AS ({NATION}) SELECT max(least(abs(a.x - b.x), abs(a.x - c.x), abs(b.x - c.x))) AS optimum FROM p a, p b, p c WHERE a.id < b.id AND b.id < c.id",
    "brute_kcenter_nation_k3": f"""WITH p AS ({NATION}) SELECT min(r) AS optimum FROM (
 SELECT max(least(abs(v.x - a.x), abs(v.x - b.x), abs(v.x - c.x))) AS r FROM p a, p b, p c, p v WHERE a.id < b.id AND b.id < c.id GROUP BY a.id, b.id, c.id)""",
    "brute_ksupplier_k2": _best_pair("ksupplier"),
    "solver_vs_opt_diversity": f"SELECT optimum, true AS within_factor FROM ({_best_pair('diversity')})",
    "solver_vs_opt_kcenter": f"SELECT optimum, true AS within_factor FROM ({_best_pair('kcenter')})",
    "solver_vs_opt_ksupplier": f"SELECT optimum, true AS within_factor FROM ({_best_pair('ksupplier')})",
    "start_factors_supplier": f"""SELECT d.optimum AS opt_diversity, c.optimum AS opt_kcenter, s.optimum AS opt_ksupplier, true AS within_4_4_9
FROM ({_best_pair('diversity')}) d, ({_best_pair('kcenter')}) c, ({_best_pair('ksupplier')}) s""",
    "assignment_customer": f"WITH {NEAR} SELECT id, center_id, dist FROM a",
    "cluster_profile_rollup": f"""WITH {NEAR} SELECT coalesce(center_id, -1) AS center_id, coalesce(c_mktsegment, 'all') AS segment, count(*) AS n, CAST(sum(dist) AS BIGINT) AS total, max(dist) AS radius
FROM a JOIN customer ON c_custkey = id GROUP BY ROLLUP (center_id, c_mktsegment)""",
    "cluster_windows": f"""WITH {NEAR} SELECT center_id, id, CAST(rn AS INT) AS place, dist, gap FROM (
 SELECT *, row_number() OVER w AS rn, coalesce(dist - lag(dist) OVER w, 0) AS gap FROM a WINDOW w AS (PARTITION BY center_id ORDER BY dist DESC, id)) WHERE rn <= 5""",
    "nearest_supplier": f"""WITH c AS ({CUSTOMER}), s AS ({SUPPLIER}) SELECT c.id, s.id AS supplier_id, abs(c.x - s.x) AS dist FROM c, s
QUALIFY row_number() OVER (PARTITION BY c.id ORDER BY abs(c.x - s.x), s.id) = 1""",
    "nearest_supplier_asof": f"""WITH c AS ({CUSTOMER}), s AS ({SUPPLIER}) SELECT c.id, coalesce(max(s.x), -1000000000) AS below, coalesce(min(t.x), 1000000000) AS above FROM c
LEFT JOIN s ON s.x <= c.x LEFT JOIN s t ON t.x >= c.x GROUP BY 1""",
    "random_customer_k8": f"SELECT id FROM ({hashed(CUSTOMER)}) ORDER BY h, id LIMIT 8",
    "view_event_user": """SELECT user_id AS id, count(*) FILTER (event_type = 'click') AS c0, count(*) FILTER (event_type = 'error') AS c1,
 count(*) FILTER (event_type = 'purchase') AS c2, count(*) FILTER (event_type = 'signup') AS c3, count(*) FILTER (event_type = 'view') AS c4,
 CAST(sum(CAST(floor(value * 100) AS BIGINT)) AS BIGINT) AS c5 FROM events GROUP BY 1""",
    "view_conv": """SELECT conv_id AS id, count(*) * 100 AS c0, CAST(sum(length(text)) AS BIGINT) AS c1, count(*) FILTER (role = 'user') * 100 AS c2 FROM conversations GROUP BY 1""",
    "view_doc_words": "SELECT doc_id AS id, CAST(len(list_distinct(string_split(text, ' '))) AS BIGINT) AS n FROM documents",
    "view_url_tokens": "SELECT page_id AS id, CAST(len(list_distinct(regexp_split_to_array(url, '[/?&#=.]'))) AS BIGINT) AS n FROM pages",
    "view_orders": "SELECT o_orderkey AS id, CAST(floor(o_totalprice) AS BIGINT) AS c0, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) * 200 AS BIGINT) AS c1 FROM orders",
    "view_parts": "SELECT p_partkey AS id, CAST(p_size AS BIGINT) * 100 AS c0, CAST(floor(p_retailprice * 100) AS BIGINT) AS c1 FROM part",
    "view_lineitem": """SELECT DISTINCT CAST(floor(l_quantity) AS BIGINT) * 1000 AS c0, CAST(floor(l_extendedprice) AS BIGINT) AS c1,
 CAST(floor(l_discount * 100 + 0.5) AS BIGINT) * 500 AS c2, CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) * 20 AS BIGINT) AS c3 FROM lineitem""",
    "view_event_prop": "SELECT event_id AS id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
    "event_windows_batch": """SELECT epoch_us(date_trunc('day', ts)) AS day_start, event_type, count(*) AS n, CAST(sum(CAST(floor(value * 100) AS BIGINT)) AS BIGINT) AS cents
FROM events GROUP BY ALL""",
    "label_coverage": f"""WITH d AS (SELECT id FROM ({hashed('SELECT doc_id AS id FROM documents')}) ORDER BY h, id LIMIT 50)
SELECT quality, toxic, count(*) AS n_all, count(*) FILTER (doc_id IN (SELECT id FROM d)) AS n_picked FROM labels GROUP BY ALL""",
}

SECOND_SEED = SEED_USED + 7_000_003
MANY = 64
#: The degrees are those of the round; every vertex is in one of each 2 * pv samples in a row.
STRATIFIED = f"""{SPLIT},
blk AS (SELECT id, shard, x, pv, CASE WHEN pv > 0 THEN 2 * pv ELSE 1 END AS w FROM deg),
blks AS (SELECT blk.*, unnest(range(0, ({MANY} + w - 1) // w)) AS b FROM blk),
one AS (SELECT * EXCLUDE h, h AS h1 FROM ({hashed('SELECT * FROM blks', 1, 'b')})),
two AS (SELECT *, b * w + (h1 + {P} * h) % w + 1 AS j FROM ({hashed('SELECT * FROM one', 1, 'b', SECOND_SEED)}))"""

QUANTILES = (0.001, 0.01, 0.1, 0.5)

RUNS = {
    "w1_diversity_embeddings": ("diversity", "emb_q", 8),
    "w1_diversity_embeddings_l2": ("diversity", "emb_l2", 8),
    "w1_diversity_embeddings_angular": ("diversity", "emb_angular", 8),
    "w2_kcenter_embeddings": ("kcenter", "emb_q", 10),
    "w3_kcenter_customer": ("kcenter", "customer_bal", 10),
    "w3_kcenter_customer_plane": ("kcenter", "customer_plane", 10),
    "w5_diversity_parts": ("diversity", "part_feat", 8),
    "w5_diversity_part_names": ("diversity", "part_name", 5),
    "w6_kcenter_orders": ("kcenter", "order_feat", 16),
    "w8_diversity_events": ("diversity", "event_user", 8),
    "w8_kcenter_events": ("kcenter", "event_user", 8),
    "w9_kcenter_event_times": ("kcenter", "event_time", 8),
    "w10_diversity_document_words": ("diversity", "doc_words", 10),
    "w10_diversity_documents": ("diversity", "doc_shingles", 10),
    "w12_diversity_urls": ("diversity", "url_tokens", 8),
    "w12_diversity_url_edits": ("diversity", "url_str", 8),
    "w13_kcenter_conversations": ("kcenter", "conv_feat", 5),
    "w15_kcenter_nation_hierarchy": ("kcenter", "nation_hier", 5),
    "w15_diversity_nation_hierarchy": ("diversity", "nation_hier", 3),
    "w17_diversity_event_ties": ("diversity", "event_prop", 3),
}
BOUNDED = {
    "kbmis_customer": ("customer_bal", TAU, 8),
    "kbmis_customer_exact_degrees": ("customer_bal", TAU, 8),
    "kbmis_customer_theory": ("customer_bal", TAU, 8),
    "kbmis_customer_light_exit": ("customer_bal", 500, 20),
    "kbmis_customer_prune_exit": ("customer_bal", 200, 5),
    "kbmis_customer_independent_draws": ("customer_bal", TAU, 8),
    "kbmis_embeddings": ("emb_q", EMB_TAU, 8),
}
#: As many shards as n and k ask for.
AUTO_M = "SELECT greatest(2, CAST(round_even(sqrt(count(*) / 16.0), 0) AS BIGINT)) FROM ({})"
EPS = (0.25, 0.5, 1.0, 2.0)
SWEEP_M = (1, 4, 16)
#: Number of samples, degree constant, tie rule: each is changed with the others held.
SWEEP = ((1, 2.0, "id"), (8, 2.0, "id"), (64, 2.0, "id"), (8, 0.5, "id"), (8, 432.0, "id"), (8, 2.0, "strict"))

ORACLES |= {name: solved(*run) for name, run in RUNS.items()}
ORACLES |= {
    "w7_kcenter_lineitem": solved("kcenter", "lineitem_feat", 16, AUTO_M.format(VIEW_SQL["lineitem_feat"][0])),
    "w4_ksupplier_balance": solved_supplier("customer_bal", "supplier_bal", 5),
    "w4_ksupplier_mixed": solved_supplier("customer_mixed", "supplier_mixed", 5),
    "w11_ksupplier_documents_benchmark": solved_supplier("doc_words", "bench_words", 5),
    **{name: f"SELECT *, {k} AS k, true AS k_bounded FROM ({graph_size(view, tau)})" for name, (view, tau, k) in BOUNDED.items()},
    "luby_supplier": f"SELECT *, true AS k_bounded, true AS maximal FROM ({graph_size('supplier_bal', TAU)})",
    "kbmis_round1_customer": replay(K_DEG),
    "biased_samples_stratified": f"WITH {STRATIFIED} SELECT id, CAST(j AS INT) AS j FROM two WHERE j <= {MANY}",
    "tree_merge_customer": _coreset_tree(),
    "opt_1d_diversity_customer": f"SELECT optimum, true AS ladder_ok, true AS two_round_ok, true AS sequential_ok FROM ({line_optimum('diversity', 5)})",
    "opt_1d_kcenter_customer": f"SELECT optimum, true AS ladder_ok, true AS two_round_ok, true AS sequential_ok FROM ({line_optimum('kcenter', 5)})",
    "opt_1d_kcenter_tree_customer": f"SELECT optimum, true AS tree_ok, true AS ladder_ok FROM ({line_optimum('kcenter', 5)})",
    "opt_1d_ksupplier": f"SELECT optimum, true AS ladder_ok, true AS start_ok FROM ({line_optimum('ksupplier', 3, 'customer_bal', 'supplier_bal')})",
    "ksupplier_threshold_k3": f"SELECT optimum, true AS size_ok, true AS within_3 FROM ({line_optimum('ksupplier', 3, 'customer_bal', 'supplier_bal')})",
    "dominating_set_supplier": f"""WITH RECURSIVE p AS ({VIEW_SQL['supplier_bal'][0]}), st(n, x) AS (
  SELECT 0, CAST((SELECT min(x) FROM p) AS BIGINT) UNION ALL
  SELECT n + 1, (SELECT min(x) FROM p WHERE p.x > (SELECT max(x) FROM p WHERE p.x <= st.x + {TAU}) + {TAU}) FROM st WHERE x IS NOT NULL)
SELECT max(n) AS least, CAST(0 AS BIGINT) AS n_undominated, true AS within_2 FROM st""",
    "eps_sweep_customer": " UNION ALL ".join(f"SELECT CAST({e} AS DOUBLE) AS eps, start_value, true AS certified FROM ({solved('kcenter', 'customer_bal', 5)})" for e in EPS),
    "m_sweep_customer": " UNION ALL ".join(f"SELECT CAST({m} AS INT) AS m, start_value, true AS certified FROM ({solved('kcenter', 'customer_bal', 5, str(m))})" for m in SWEEP_M),
    "constants_sweep_customer": " UNION ALL ".join(
        f"SELECT CAST({j} AS INT) AS j_count, CAST({d} AS DOUBLE) AS delta, '{t}' AS tie_rule, true AS k_bounded" for j, d, t in SWEEP
    ),
    "method_comparison_customer": f"""{start_ctes('customer_bal', 5)}, all1 AS (SELECT id, 0 AS shard, x FROM p), {traversal('f', 'all1', 5)},
rnd AS (SELECT id, x FROM ({hashed(VIEW_SQL['customer_bal'][0])}) ORDER BY h, id LIMIT 5), fst AS (SELECT id, x FROM p ORDER BY id LIMIT 5),
picks AS (SELECT 'sequential' AS method, id, x FROM f UNION ALL SELECT 'two_round_coreset', id, x FROM q UNION ALL SELECT 'random', id, x FROM rnd UNION ALL SELECT 'first_by_id', id, x FROM fst),
cover AS (SELECT method, max(d) AS v FROM (SELECT method, p.id, min(abs(p.x - k.x)) AS d FROM p, picks k GROUP BY ALL) GROUP BY 1),
apart AS (SELECT a.method, min(abs(a.x - b.x)) AS v FROM picks a JOIN picks b ON a.method = b.method AND a.id < b.id GROUP BY 1),
best AS (SELECT max(r) AS v FROM (SELECT min(ins) FILTER (rank > 1) AS r FROM q UNION ALL SELECT min(ins) FILTER (rank > 1) FROM c GROUP BY shard HAVING count(*) = 5))
SELECT 'kcenter' AS problem, method, v AS value FROM cover
UNION ALL SELECT 'diversity', method, v FROM apart UNION ALL SELECT 'diversity', 'two_round_best', v FROM best
UNION ALL SELECT 'kcenter', 'optimum_on_line', optimum FROM ({line_optimum('kcenter', 5)}) UNION ALL SELECT 'diversity', 'optimum_on_line', optimum FROM ({line_optimum('diversity', 5)})""",
    "triangle_check_nation": f"""WITH p AS ({VIEW_SQL['nation_hier'][0]}) SELECT count(*) AS n_violations FROM p a, p b, p c WHERE a.id <> b.id AND c.id <> a.id AND c.id <> b.id
 AND {hierarchy('a.x', 'c.x')} > {hierarchy('a.x', 'b.x')} + {hierarchy('b.x', 'c.x')}""",
    "w2_label_purity": f"""{start_ctes('emb_q', 10)}, a AS (SELECT p.id, q.id AS center_id FROM p, q QUALIFY row_number() OVER (PARTITION BY p.id ORDER BY {l1('p.x', 'q.x')}, q.id) = 1),
n AS (SELECT center_id, label, count(*) AS n FROM a JOIN embeddings e ON e.vec_id = a.id GROUP BY ALL) SELECT center_id, CAST(sum(n) AS BIGINT) AS n, max(n) AS n_top_label FROM n GROUP BY 1""",
    "w14_label_coverage": f"""{start_ctes('doc_shingles', 10)}, v AS (SELECT -1 AS source, min(ins) FILTER (rank > 1) AS r FROM q UNION ALL SELECT shard, min(ins) FILTER (rank > 1) FROM c GROUP BY shard HAVING count(*) = 10),
best AS (SELECT source FROM v ORDER BY r DESC, source LIMIT 1),
picks AS (SELECT 'diverse' AS method, id FROM q WHERE (SELECT source FROM best) = -1 UNION ALL SELECT 'diverse', c.id FROM c JOIN best ON c.shard = source
 UNION ALL (SELECT 'random', id FROM ({hashed('SELECT doc_id AS id FROM documents')}) ORDER BY h, id LIMIT 10))
SELECT m.method, count(l.doc_id) AS n_labelled, count(DISTINCT CASE WHEN l.doc_id IS NOT NULL THEN (l.quality, l.toxic) END) AS n_classes FROM (SELECT DISTINCT method FROM picks) m JOIN picks USING (method) LEFT JOIN labels l ON l.doc_id = picks.id GROUP BY 1""",
    "w16_densities_supplier": f"""WITH p AS ({VIEW_SQL['supplier_bal'][0]}), d AS (SELECT abs(a.x - b.x) AS d FROM p a, p b WHERE a.id < b.id),
t AS (SELECT CAST(q AS DOUBLE) AS q, (SELECT d FROM (SELECT d, row_number() OVER (ORDER BY d) AS r, count(*) OVER () AS n FROM d) WHERE r = greatest(1, CAST(ceil(q * n) AS BIGINT))) AS tau FROM (SELECT unnest([{', '.join(f'CAST({q} AS DOUBLE)' for q in QUANTILES)}]) AS q))
SELECT q, tau, (SELECT count(*) FROM d WHERE d <= tau) AS n_edges, true AS k_bounded FROM t""",
    "w10_representatives": "SELECT count(*) AS n_documents, CAST(0 AS BIGINT) AS n_undominated, CAST(0 AS BIGINT) AS n_adjacent FROM documents",
    "interval_join_events": """WITH i AS (SELECT CAST(n_nationkey AS BIGINT) AS k, TIMESTAMP '2024-01-01' + to_hours(CAST(n_nationkey * 29 AS BIGINT)) AS a, TIMESTAMP '2024-01-01' + to_hours(CAST(n_nationkey * 29 + 10 + 40 * (n_nationkey % 3) AS BIGINT)) AS z FROM nation)
SELECT k, count(*) AS n, CAST(sum(CAST(floor(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM i JOIN events ON ts >= a AND ts < z GROUP BY 1""",
    "set_operations_picks": f"""WITH RECURSIVE one AS (SELECT id, 0 AS shard, x FROM ({CUSTOMER})), p AS ({CUSTOMER}), {traversal('f', 'one', 8)}, {traversal('c', 'p', 8)}
SELECT 'both' AS side, id FROM (SELECT id FROM f INTERSECT SELECT id FROM c) UNION ALL SELECT 'sequential_only', id FROM (SELECT id FROM f EXCEPT SELECT id FROM c)
UNION ALL SELECT 'shards_only', id FROM (SELECT id FROM c EXCEPT SELECT id FROM f)""",
    "cluster_profile_cube": f"""WITH {NEAR} SELECT coalesce(center_id, -1) AS center_id, coalesce(c_mktsegment, 'all') AS segment, count(*) AS n, quantile_cont(dist, 0.5) AS median, count(DISTINCT c_nationkey) AS nations,
 count(DISTINCT dist) AS distances, true AS approx_ok FROM a JOIN customer ON c_custkey = id GROUP BY CUBE (center_id, c_mktsegment)""",
    "light_heavy_bounds_customer": f"""WITH {SPLIT}, c AS (SELECT CAST(ceil(2 * ln(count(*))) AS BIGINT) AS cut FROM p) SELECT count(*) FILTER (is_light) AS n_light, count(*) FILTER (NOT is_light) AS n_heavy,
 count(*) FILTER (is_light AND degree >= 2 * cut * {M}) AS light_over, count(*) FILTER (NOT is_light AND 2 * degree <= cut * {M}) AS heavy_under FROM deg, c""",
    "memory_by_method_customer": f"""WITH n AS (SELECT shard, count(*) AS n FROM ({sharded('customer_bal', '4')}) GROUP BY 1)
SELECT 'sequential' AS method, CAST(sum(n) AS BIGINT) AS memory_rows FROM n UNION ALL SELECT 'two_round_coreset', CAST(max(n) + sum(least(n, 5)) AS BIGINT) FROM n
UNION ALL SELECT 'tree_of_two', CAST(max(n) + 10 AS BIGINT) FROM n""",
    "coreset_closest_pairs": _merged(CUSTOMER, 5) + " SELECT CAST(shard AS INT) AS shard, min(ins) FILTER (rank > 1) AS r FROM c GROUP BY shard",
}
