"""SQL texts for an independent engine: graphs, weights, samples by hash coins and greedy, all rebuilt from the base tables."""

from __future__ import annotations

ONE = 1 << 48

W = {
    "W1": "SELECT DISTINCT src, dst FROM (SELECT lag(o_custkey) OVER (PARTITION BY l_partkey ORDER BY o_orderdate, o_orderkey, o_custkey) src, o_custkey dst FROM (SELECT DISTINCT l_partkey, o_custkey, o_orderdate, o_orderkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey)) WHERE src IS NOT NULL AND src <> dst",
    "W2": "SELECT DISTINCT src, dst FROM (SELECT lag(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) src, user_id dst FROM events) WHERE src IS NOT NULL AND src <> dst",
    "W3": "SELECT DISTINCT a.l_partkey src, b.l_partkey dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber < b.l_linenumber WHERE a.l_partkey <> b.l_partkey",
    "W5": "SELECT DISTINCT a.user_id src, b.user_id dst FROM events a JOIN events b ON b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE AND a.user_id <> b.user_id",
}
NEAREST = "SELECT a.vec_id, b.vec_id near, round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / sqrt(list_dot_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[]) * list_dot_product(b.embedding::DOUBLE[], b.embedding::DOUBLE[])), 5) cos FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id"
W["W4"] = f"SELECT near src, vec_id dst FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY cos DESC, near) k FROM ({NEAREST})) WHERE k <= 5"
FLOW = "SELECT s_nationkey::BIGINT src, c_nationkey::BIGINT dst, count(*) flow FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE s_nationkey <> c_nationkey GROUP BY 1, 2"
W["W6"] = f"SELECT src, dst FROM ({FLOW})"
_ROLE = "CASE role WHEN 'system' THEN 0 WHEN 'user' THEN 1 WHEN 'assistant' THEN 2 END"
DIALOG = f"SELECT src, dst, count(*) flow FROM (SELECT lag(r) OVER (PARTITION BY conv_id ORDER BY turn, role) src, r dst FROM (SELECT conv_id, turn, role, ({_ROLE})::BIGINT r FROM conversations WHERE role IN ('system', 'user', 'assistant'))) WHERE src IS NOT NULL AND src <> dst GROUP BY 1, 2"
W["W7"] = f"SELECT src, dst FROM ({DIALOG})"
W["W8"] = f"SELECT src, dst FROM ({W['W1']}) UNION SELECT dst, src FROM ({W['W1']})"
NODES = {"W4": "SELECT DISTINCT vec_id node FROM embeddings", "W5": "SELECT DISTINCT user_id node FROM events", "W7": "SELECT range node FROM range(3)", "W8": "SELECT c_custkey node FROM customer", "W1": "SELECT c_custkey node FROM customer", "W2": "SELECT DISTINCT user_id node FROM events", "W3": "SELECT p_partkey node FROM part", "W6": "SELECT n_nationkey::BIGINT node FROM nation"}

INCIDENCE = {
    "custpart": "SELECT DISTINCT o_custkey set_id, l_partkey elem_id FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "suppcust": "SELECT DISTINCT l_suppkey set_id, o_custkey elem_id FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "doctoken": "SELECT DISTINCT doc_id set_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) elem_id FROM documents",
    "pagelink": "SELECT DISTINCT page_id set_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) elem_id FROM pages",
    "userkind": "SELECT DISTINCT user_id set_id, event_type || '#' || json_extract_string(props, '$.k') elem_id FROM events",
    "near_W1": f"SELECT src set_id, dst elem_id FROM ({W['W1']})",
    "near_W2": f"SELECT src set_id, dst elem_id FROM ({W['W2']})",
    "near_W3": f"SELECT src set_id, dst elem_id FROM ({W['W3']})",
}


def coin(*parts: str) -> str:
    return f"('0x' || substr(md5(concat_ws('|', {', '.join(parts)})), 1, 12))::BIGINT"


def root(rr: str, n: str, seed: int = 42) -> str:
    return f"(('0x' || substr(md5(concat_ws('|', 'root', '{seed}', {rr})), 1, 15))::BIGINT % {n})"


def weighted(graph: str) -> str:
    """src, dst, indeg, p48, rank, lo48, hi48."""
    return f"SELECT src, dst, indeg, p48, rank, rank * p48 lo48, rank * p48 + p48 hi48 FROM (SELECT src, dst, count(*) OVER (PARTITION BY dst) indeg, {ONE} // count(*) OVER (PARTITION BY dst) p48, row_number() OVER (PARTITION BY dst ORDER BY src) - 1 rank FROM ({W[graph]}))"


def dialog_worlds() -> str:
    """CTEs of all live-edge worlds of the dialog graph: e(i, src, dst, p), pr(model, w, prob), r(w, node0, node): node is reached from node0."""
    share = f"SELECT src, dst, flow / sum(flow) OVER (PARTITION BY dst) p FROM ({DIALOG})"
    heads = "SELECT w, dst, count_if(l) picks, CASE WHEN count_if(l) = 0 THEN 1 - sum(p) ELSE sum(CASE WHEN l THEN p END) END q FROM live GROUP BY w, dst"
    return ", ".join([
        f"WITH RECURSIVE e AS MATERIALIZED (SELECT row_number() OVER (ORDER BY src, dst) - 1 i, src, dst, p FROM ({share}))",
        "worlds AS MATERIALIZED (SELECT unnest(range((SELECT pow(2, count(*))::BIGINT FROM e))) w)",
        "live AS MATERIALIZED (SELECT w, src, dst, p, (w >> i) & 1 = 1 l FROM worlds, e)",
        f"pr AS MATERIALIZED (SELECT 'ic' model, w, product(CASE WHEN l THEN p ELSE 1 - p END) prob FROM live GROUP BY w UNION ALL SELECT 'lt', w, product(q) FROM ({heads}) GROUP BY w HAVING max(picks) <= 1)",
        "r AS (SELECT w, n node0, n node FROM worlds, (SELECT unnest(range(3)) n) UNION SELECT r.w, r.node0, live.dst FROM r JOIN live ON live.w = r.w AND live.src = r.node WHERE live.l)",
    ])


def live_edge(model: str, seed: int, r: str = "r") -> str:
    """Whether edge e is live in the world of RR set r."""
    if model == "ic":
        return f"{coin(chr(39) + 'ic' + chr(39), chr(39) + str(seed) + chr(39), r + '.rr', 'e.src', 'e.dst')} < e.p48"
    if model == "all":
        return f"{coin(chr(39) + 'all' + chr(39), chr(39) + str(seed) + chr(39), r + '.rr', 'e.dst')} < {ONE // 2}"
    return "{0} >= e.lo48 AND {0} < e.hi48".format(coin("'lt'", f"'{seed}'", f"{r}.rr", "e.dst"))


def graph_ctes(graph: str) -> str:
    """CTEs e (weighted edges) and v(node, idx)."""
    return f"e AS MATERIALIZED ({weighted(graph)}), v AS MATERIALIZED (SELECT node, row_number() OVER (ORDER BY node) - 1 idx FROM ({NODES[graph]}))"


def walks(model: str, theta: str, seed: int = 42, at: str = "") -> str:
    """CTEs roots and r(rr, node) over e and v, with a suffix; theta may be a scalar subquery."""
    t = f"SELECT rr, {root('rr', '(SELECT count(*) FROM v)', seed)} idx FROM (SELECT unnest(range({theta}))::BIGINT rr)"
    return f"roots{at} AS MATERIALIZED (SELECT rr, node FROM ({t}) JOIN v USING (idx)), r{at} AS (SELECT rr, node FROM roots{at} UNION SELECT r{at}.rr, e.src FROM r{at} JOIN e ON e.dst = r{at}.node WHERE {live_edge(model, seed, 'r' + at)})"


def samples(graph: str, model: str, theta: int, seed: int = 42) -> str:
    """CTEs e, v, roots, r(rr, node)."""
    return f"{graph_ctes(graph)}, {walks(model, str(theta), seed)}"


def greedy(mem: str, k: int, prefix: str = "g", weight: str = "count(*)") -> str:
    """CTEs from mem(set_id, elem_id[, w]); the last one, {prefix}all, is (step, node, gain, covered)."""
    out = [f"{prefix}m AS MATERIALIZED ({mem})"]
    for i in range(1, k + 1):
        left = f"{prefix}m" if i == 1 else f"{prefix}l{i - 1}"
        out.append(f"{prefix}s{i} AS MATERIALIZED (SELECT set_id node, ({weight})::BIGINT gain FROM {left} GROUP BY set_id ORDER BY gain DESC, node LIMIT 1)")
        out.append(f"{prefix}l{i} AS MATERIALIZED (SELECT * FROM {left} WHERE elem_id NOT IN (SELECT elem_id FROM {left} WHERE set_id = (SELECT node FROM {prefix}s{i})))")
    union = " UNION ALL ".join(f"SELECT {i} step, node, gain FROM {prefix}s{i}" for i in range(1, k + 1))
    out.append(f"{prefix}all AS (SELECT step::INTEGER step, node::BIGINT node, gain, (sum(gain) OVER (ORDER BY step))::BIGINT covered FROM ({union}))")
    return ", ".join(out)


def rr_greedy(graph: str, model: str, theta: int, k: int) -> str:
    return f"WITH RECURSIVE {samples(graph, model, theta)}, {greedy('SELECT node set_id, rr elem_id FROM r', k)} SELECT * FROM gall"


def cover_greedy(name: str, k: int) -> str:
    return f"WITH {greedy(INCIDENCE[name], k)} SELECT * FROM gall"


def part_picks(mem: str, part: str, k: int) -> str:
    """CTEs of each part's own greedy; pall(part, node, gain, step)."""
    out = [f"pm AS MATERIALIZED (SELECT {part} part, set_id, elem_id FROM ({mem}))"]
    for i in range(1, k + 1):
        left = "pm" if i == 1 else f"pl{i - 1}"
        out.append(f"ps{i} AS MATERIALIZED (SELECT part, node, gain FROM (SELECT part, set_id node, count(*) gain, row_number() OVER (PARTITION BY part ORDER BY count(*) DESC, set_id) k FROM {left} GROUP BY part, set_id) WHERE k = 1)")
        out.append(f"pl{i} AS MATERIALIZED (SELECT l.* FROM {left} l WHERE NOT EXISTS (SELECT 1 FROM {left} x JOIN ps{i} s ON x.part = s.part AND x.set_id = s.node WHERE x.part = l.part AND x.elem_id = l.elem_id))")
    union = " UNION ALL ".join(f"SELECT part, node, gain, {i} step FROM ps{i}" for i in range(1, k + 1))
    out.append(f"pall AS ({union})")
    return ", ".join(out)


def two_round(name: str, part: str, k: int) -> str:
    mem = INCIDENCE[name]
    return f"WITH {part_picks(mem, part, k)}, {greedy('SELECT set_id, elem_id FROM pm WHERE set_id IN (SELECT node FROM pall)', k)} SELECT * FROM gall"


def best_of(name: str, part: str, k: int, kappa: int) -> str:
    """The greedy on the union of core-sets of kappa sets, or the first k picks of the best part where that covers more."""
    merged = greedy("SELECT set_id, elem_id FROM pm WHERE set_id IN (SELECT node FROM pall WHERE gain > 0)", k)
    own = f"own AS (SELECT part, step::INTEGER step, node::BIGINT node, gain, (sum(gain) OVER (PARTITION BY part ORDER BY step))::BIGINT covered FROM pall WHERE step <= {k} AND gain > 0), top AS (SELECT part, max(covered) c FROM own GROUP BY part ORDER BY c DESC, part LIMIT 1)"
    better = "(SELECT c FROM top) > (SELECT max(covered) FROM gall)"
    return f"WITH {part_picks(INCIDENCE[name], part, kappa)}, {merged}, {own} SELECT * FROM gall WHERE NOT {better} UNION ALL SELECT step, node, gain, covered FROM own WHERE {better} AND part = (SELECT part FROM top)"


def budgeted(mem: str, cost: str, budget: int) -> str:
    """CTEs of the greedy by gain per cost among the sets that still fit, costs of 1 at least; ball is its answer or the best single set."""
    out = [f"bm AS MATERIALIZED ({mem})"]
    for i in range(1, budget + 1):
        left = "bm" if i == 1 else f"bl{i - 1}"
        spent = "0" if i == 1 else f"(SELECT spent FROM bs{i - 1})"
        out.append(f"bs{i} AS MATERIALIZED (SELECT node, gain, {spent} + {cost} spent FROM (SELECT set_id node, count(*) gain FROM {left} GROUP BY set_id) WHERE {spent} + {cost} <= {budget} ORDER BY gain::DOUBLE / {cost} DESC, node LIMIT 1)")
        out.append(f"bl{i} AS MATERIALIZED (SELECT * FROM {left} WHERE elem_id NOT IN (SELECT elem_id FROM {left} WHERE set_id = (SELECT node FROM bs{i})))")
    union = " UNION ALL ".join(f"SELECT {i} step, node, gain FROM bs{i}" for i in range(1, budget + 1))
    out.append(f"bgreedy AS (SELECT step::INTEGER step, node::BIGINT node, gain, (sum(gain) OVER (ORDER BY step))::BIGINT covered FROM ({union}))")
    out.append(f"bone AS (SELECT 1::INTEGER step, node::BIGINT node, gain, gain covered FROM (SELECT set_id node, count(*) gain FROM bm GROUP BY set_id) WHERE {cost} <= {budget} ORDER BY gain DESC, node LIMIT 1)")
    better = "(SELECT gain FROM bone) > (SELECT max(covered) FROM bgreedy)"
    out.append(f"ball AS (SELECT * FROM bgreedy WHERE NOT {better} UNION ALL SELECT * FROM bone WHERE {better})")
    return ", ".join(out)


#: Search rounds that the SQL of the two-phase maximiser has; it gives no row where a later one would be needed.
ROUNDS = 4


def two_phase(graph: str, model: str, k: int, epsilon: float) -> str:
    """CTEs of the whole maximiser, sample sizes included: search(t, guess, theta, covered, ok), fin(theta), and gall."""
    e1 = "(1 - exp(-1))"
    star = lambda d: f"2 * n * pow({e1} * sqrt(ln(2) + ln(2) - {d}) + sqrt({e1} * (lnc + ln(2) + ln(2) - {d})), 2) / {epsilon * epsilon}"  # noqa: E731  d = ln(delta')
    fits = lambda d: f"(ceil({star(d)}) * exp({d}) <= 1 / n)"
    e = 2**0.5 * epsilon
    out = [
        graph_ctes(graph),
        f"par AS MATERIALIZED (SELECT n, lgamma(n + 1) - lgamma({k + 1}) - lgamma(n - {k} + 1) lnc FROM (SELECT count(*)::DOUBLE n FROM v))",
        f"low AS MATERIALIZED (SELECT max(x) lo FROM (SELECT *, -ln(n) - 1 - 5 * unnest(range(60)) x FROM par) WHERE {fits('x')})",
        f"cut AS (SELECT 0 i, lo, -ln(n) hi FROM par, low UNION ALL SELECT i + 1, CASE WHEN {fits('(lo + hi) / 2')} THEN (lo + hi) / 2 ELSE lo END, CASE WHEN {fits('(lo + hi) / 2')} THEN hi ELSE (lo + hi) / 2 END FROM cut, par WHERE i < 200)",
        f"lam AS MATERIALIZED (SELECT n, (2 + 2 * {e} / 3) * (lnc + ln(2) - lo + ln(greatest(log2(n), 1))) * n / {e * e} l1, {star('lo')} l2, lo FROM cut, par WHERE i = 200)",
        f"th AS MATERIALIZED (SELECT t, n, n / pow(2, t) guess, ceil(l1 / (n / pow(2, t)))::BIGINT theta FROM (SELECT *, unnest(range(1, {ROUNDS + 1})) t FROM lam) WHERE t <= greatest(1, floor(log2(n)) - 1))",
        walks(model, "(SELECT max(theta) FROM th)", at="1"),
        part_picks("SELECT t, node set_id, rr elem_id FROM r1 JOIN th ON rr < theta", "t", k),
        f"search AS MATERIALIZED (SELECT t, n, guess, theta, covered, n * covered / theta / (1 + {e}) lb, n * covered / theta >= (1 + {e}) * guess ok FROM th JOIN (SELECT part, sum(gain)::BIGINT covered FROM pall GROUP BY part) ON part = t)",
        f"stop AS (SELECT coalesce((SELECT min(t) FROM search WHERE ok), CASE WHEN n < pow(2, {ROUNDS + 2}) THEN {ROUNDS + 1} END) last FROM par)",
        "fin AS MATERIALIZED (SELECT greatest(ceil(max(l2) / max(CASE WHEN ok AND t = last THEN lb ELSE 1 END)), max(theta))::BIGINT theta FROM search, stop, lam WHERE t <= last)",
        walks(model, "(SELECT theta FROM fin)", at="2"),
        greedy("SELECT node set_id, rr elem_id FROM r2", k),
    ]
    return ", ".join(out)
