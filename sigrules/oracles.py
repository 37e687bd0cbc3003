"""DuckDB statements that compute what the registered queries return, without any pruning."""

from __future__ import annotations

TAU95 = "3.841458820694124"

_TOKENS = "list_distinct(regexp_extract_all(lower(text), '[a-z]+'))"
ORDER_ITEMS = """items AS (
    SELECT l_orderkey AS tid, 'br=' || p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey
    UNION SELECT l_orderkey, 'ty=' || p_type FROM lineitem JOIN part ON l_partkey = p_partkey
    UNION SELECT l_orderkey, 'rf=' || l_returnflag FROM lineitem JOIN part ON l_partkey = p_partkey
    UNION SELECT o_orderkey, 'seg=' || c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey
    UNION SELECT o_orderkey, 'nat=' || c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey)"""
URGENT = f"""WITH {ORDER_ITEMS},
u AS (SELECT o_orderkey AS tid, 1 AS w, CASE WHEN o_orderpriority = '1-URGENT' THEN 1 ELSE 0 END AS c FROM orders)"""
TOXIC = f"""WITH u AS (SELECT doc_id AS tid, 1 AS w, CASE WHEN toxic = 1 THEN 1 ELSE 0 END AS c FROM documents JOIN labels USING (doc_id)),
items AS (SELECT doc_id AS tid, unnest({_TOKENS}) AS item FROM documents JOIN labels USING (doc_id))"""
RETURNED = """WITH lines AS (
    SELECT l_returnflag AS rf, l_linestatus AS ls, CAST(round(l_discount * 100) AS INT) AS di, CAST(round(l_tax * 100) AS INT) AS tx,
        year(l_shipdate) AS yr, CAST(floor(l_quantity / 10) AS INT) AS qb, p_type AS ty FROM lineitem JOIN part ON l_partkey = p_partkey),
g AS (SELECT *, row_number() OVER () AS tid FROM (SELECT rf, ls, di, tx, yr, qb, ty, count(*) AS w FROM lines GROUP BY ALL)),
u AS (SELECT tid, w, CASE WHEN rf = 'R' THEN 1 ELSE 0 END AS c FROM g),
items AS (
    SELECT tid, 'ls=' || ls AS item FROM g UNION ALL SELECT tid, 'di=' || di FROM g UNION ALL SELECT tid, 'tx=' || tx FROM g
    UNION ALL SELECT tid, 'yr=' || yr FROM g UNION ALL SELECT tid, 'qb=' || qb FROM g UNION ALL SELECT tid, 'ty=' || ty FROM g)"""
CONST = ", k AS (SELECT CAST(sum(w) AS BIGINT) AS n, CAST(sum(w * c) AS BIGINT) AS m FROM u)"
ONES = ", ones AS (SELECT item AS items, CAST(sum(w) AS BIGINT) AS x, CAST(sum(w * c) AS BIGINT) AS y FROM items JOIN u USING (tid) GROUP BY item)"
TWOS = """, twos AS (SELECT a.item || '|' || b.item AS items, CAST(sum(w) AS BIGINT) AS x, CAST(sum(w * c) AS BIGINT) AS y
    FROM items a JOIN items b ON a.tid = b.tid AND a.item < b.item JOIN u ON u.tid = a.tid GROUP BY a.item, b.item)"""
THREES = """, threes AS (SELECT a.item || '|' || b.item || '|' || d.item AS items, CAST(sum(w) AS BIGINT) AS x, CAST(sum(w * c) AS BIGINT) AS y
    FROM items a JOIN items b ON a.tid = b.tid AND a.item < b.item JOIN items d ON d.tid = a.tid AND b.item < d.item JOIN u ON u.tid = a.tid GROUP BY a.item, b.item, d.item)"""


def diff(y: str = "y", x: str = "x") -> str:
    return f"CAST(CAST(n AS HUGEINT) * ({y}) - CAST(m AS HUGEINT) * ({x}) AS DOUBLE)"


def chi(y: str = "y", x: str = "x") -> str:
    return f"CASE WHEN ({x}) > 0 AND ({x}) < n THEN n * {diff(y, x)} * {diff(y, x)} / (CAST(({x}) AS DOUBLE) * (n - ({x})) * m * (n - m)) ELSE 0 END"


def _e(p: str) -> str:
    return f"(CASE WHEN {p} <= 0 OR {p} >= 1 THEN 0 ELSE -({p}) * ln({p}) - (1 - {p}) * ln(1 - {p}) END)"


ENTROPY = "CASE WHEN x > 0 AND x < n THEN " + _e("(CAST(m AS DOUBLE) / n)") + " - CAST(x AS DOUBLE) / n * " + _e("(CAST(y AS DOUBLE) / x)") + " - CAST(n - x AS DOUBLE) / n * " + _e("(CAST(m - y AS DOUBLE) / (n - x))") + " ELSE 0 END"
GINI = f"CASE WHEN x > 0 AND x < n THEN {diff()} * {diff()} / (CAST(n AS DOUBLE) * n * x * (n - x)) ELSE 0 END"
PHI = f"CASE WHEN x > 0 AND x < n THEN abs({diff()}) / sqrt(CAST(x AS DOUBLE) * (n - x) * m * (n - m)) ELSE 0 END"
BOUND = f"greatest({chi('y', 'y')}, {chi('0', '(x - y)')})"


def _value(formula: str) -> str:
    return f"items, x, y, round({formula}, 6) AS value"


def _levels(*names: str) -> str:
    return "(" + " UNION ALL ".join(f"SELECT * FROM {n}" for n in names) + ") l, k"


def _digits(v: str, name: str, n: int = 5) -> str:
    e = f"(CASE WHEN abs({v}) > 0 THEN floor(log10(abs({v}))) ELSE 0 END)"
    return f"round({v} / pow(10.0, {e}), {n}) AS {name}, CAST({e} AS INT) AS {name}_e"


def _variance(items: str, rows: str, having: str, tail: str = "", bound: bool = False, pairs: bool = False) -> str:
    """Interclass variance of itemsets; rows: tid, nu; items: tid, item."""
    level = f"SELECT item AS items, i.tid, nu FROM {items} i JOIN {rows} r ON r.tid = i.tid"
    if pairs:
        level += f" UNION ALL SELECT a.item || '|' || b.item, a.tid, nu FROM {items} a JOIN {items} b ON a.tid = b.tid AND a.item < b.item JOIN {rows} r ON r.tid = a.tid"
    var = lambda x, y: f"CASE WHEN ({x}) > 0 AND ({x}) < n THEN (n * ({y}) - s * ({x})) * (n * ({y}) - s * ({x})) / (CAST(n AS DOUBLE) * ({x}) * (n - ({x}))) ELSE 0 END"
    cuts = f""", points AS (SELECT items, nu, count(*) AS c, sum(nu) AS t FROM level GROUP BY ALL),
    cut AS (SELECT items, coalesce(sum(c) OVER w, 0) AS cp, coalesce(sum(t) OVER w, 0) AS sp, sum(c) OVER (PARTITION BY items) AS cx, sum(t) OVER (PARTITION BY items) AS cy
        FROM points WINDOW w AS (PARTITION BY items ORDER BY nu ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
    best AS (SELECT items, max(greatest({var('cp', 'sp')}, {var('cx - cp', 'cy - sp')})) AS bound FROM cut, k GROUP BY items)"""
    return f""", k AS (SELECT count(*) AS n, sum(nu) AS s FROM {rows}), level AS ({level}),
    agg AS (SELECT items, count(*) AS x, sum(nu) AS y FROM level GROUP BY items){cuts if bound else ''}
    SELECT items, x, {_digits('(y / x)', 'mean_in', 3)}, {_digits('((s - y) / (n - x))', 'mean_out', 3)}, {_digits('(' + var('x', 'y') + ')', 'value')}{', ' + _digits('bound', 'bound') if bound else ''}
    FROM agg {'JOIN best USING (items)' if bound else ''}, k WHERE {var('x', 'y')} > 0 AND {having} {tail}"""


PRICED = f"WITH {ORDER_ITEMS}, kept AS (SELECT * FROM items WHERE regexp_matches(item, '^(br|ty|seg)=')), brands AS (SELECT * FROM items WHERE item LIKE 'br=%'), r AS (SELECT o_orderkey AS tid, o_totalprice AS nu FROM orders)"
FREQ_PARTS = "WITH items AS (SELECT DISTINCT l_orderkey AS tid, 'p=' || l_partkey AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey), u AS (SELECT DISTINCT l_orderkey AS tid FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"


def _frequent(head: str, share: str, allowed: str = "") -> str:
    return f"""{head}, n AS (SELECT count(*) AS n FROM u), it AS (SELECT * FROM items {allowed})
    SELECT item AS items, count(*) AS x FROM it GROUP BY item HAVING count(*) >= {share} * (SELECT n FROM n)
    UNION ALL SELECT a.item || '|' || b.item, count(*) FROM it a JOIN it b ON a.tid = b.tid AND a.item < b.item GROUP BY a.item, b.item HAVING count(*) >= {share} * (SELECT n FROM n)"""


ORDERS = f"WITH {ORDER_ITEMS}, u AS (SELECT o_orderkey AS tid FROM orders)"


def _border(points: str) -> str:
    return f"""{points}, p AS (SELECT DISTINCT x, y, x - y AS rest FROM (SELECT x, y FROM ones UNION ALL SELECT x, y FROM twos))
    SELECT DISTINCT x, y FROM p WHERE NOT EXISTS (SELECT 1 FROM p q WHERE (q.rest <= p.rest AND q.y >= p.y AND (q.rest < p.rest OR q.y > p.y)))
    OR NOT EXISTS (SELECT 1 FROM p q WHERE (q.y <= p.y AND q.rest >= p.rest AND (q.y < p.y OR q.rest > p.rest)))"""


def _significant(head: str, tau: str, *levels: str, extra: str = "") -> str:
    parts = {"ones": ONES, "twos": TWOS, "threes": THREES}
    return f"{head}{CONST}{''.join(parts[v] for v in levels)} SELECT {_value(chi())} FROM {_levels(*levels)} WHERE {chi()} >= {tau} {extra}"


def _top(head: str, n: int, *levels: str) -> str:
    """Exactly the n first by value, size, items."""
    parts = {"ones": ONES, "twos": TWOS, "threes": THREES}
    return f"{head}{CONST}{''.join(parts[v] for v in levels)} SELECT {_value(chi())} FROM {_levels(*levels)} ORDER BY {chi()} DESC, len(string_split(items, '|')), items LIMIT {n}"


def _best(head: str, n: int, *levels: str) -> str:
    """All that reach the n-th best value."""
    parts = {"ones": ONES, "twos": TWOS, "threes": THREES}
    scored = f"SELECT items, x, y, {chi()} AS v FROM {_levels(*levels)}"
    return f"{head}{CONST}{''.join(parts[v] for v in levels)}, s AS ({scored}), t AS (SELECT min(v) AS tau FROM (SELECT v FROM s ORDER BY v DESC LIMIT {n})) SELECT items, x, y, round(v, 6) AS value FROM s, t WHERE v >= tau * (1 - 1e-12)"


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    out["contingency_order_priority"] = f"""{URGENT}{CONST}{ONES}
    SELECT items, n, m, x, y, round(CAST(x AS DOUBLE) / n, 6) AS support, round(CAST(y AS DOUBLE) / x, 6) AS confidence, round(CAST(n AS DOUBLE) * y / (CAST(m AS DOUBLE) * x), 6) AS lift,
        CAST(n * y = m * x AS INT) AS independent, CASE WHEN n * y > m * x THEN '+' WHEN n * y < m * x THEN '-' ELSE '0' END AS direction, round({chi()}, 6) AS chi2 FROM ones, k"""
    for name, formula in (("chi2", chi()), ("entropy", ENTROPY), ("gini", GINI), ("gini2", f"2 * ({GINI})"), ("phi", PHI)):
        out[f"{name}_pairs_order_priority"] = f"{URGENT}{CONST}{TWOS} SELECT {_value(formula)} FROM twos, k"
    out["superset_bounds_order_priority"] = f"{URGENT}{CONST}{ONES}{TWOS} SELECT items, x, y, round({BOUND}, 6) AS bound FROM {_levels('ones', 'twos')}"
    out["count_thresholds_equiv"] = f"{URGENT}{CONST}{ONES}{TWOS} SELECT items, x, y FROM {_levels('ones', 'twos')} WHERE {BOUND} >= {TAU95}"
    out["significant_rules_order_priority"] = _significant(URGENT, TAU95, "ones", "twos")
    out["significant_rules_line_returnflag"] = _significant(RETURNED, TAU95, "ones", "twos", "threes")
    frequent_tokens = TOXIC.replace("items AS (", "every AS (") + ", items AS (SELECT * FROM every WHERE item IN (SELECT item FROM every JOIN u USING (tid) GROUP BY item HAVING sum(c) >= 2 OR count(*) - sum(c) >= 10))"
    # chi-squared of at least 100 over 399 or more texts needs a superset bound of 100: one text with C, or nine without, stay far below that
    out["significant_rules_docs_toxic"] = _significant(frequent_tokens, "100", "ones", "twos")
    out["significant_entropy_docs_toxic"] = f"{frequent_tokens}{CONST}{ONES}{TWOS} SELECT {_value(ENTROPY)} FROM {_levels('ones', 'twos')} WHERE {ENTROPY} >= 0.1"
    # an item whose own superset bound stays below the best single item can't be in a better pair
    rarer = TOXIC.replace("items AS (", "every AS (") + CONST.replace(", k AS", ", k AS MATERIALIZED") + f""", singles AS MATERIALIZED (SELECT item, sum(w) AS x, sum(w * c) AS y FROM every JOIN u USING (tid) GROUP BY item),
    floor_ AS MATERIALIZED (SELECT max({chi()}) AS f FROM singles, k), kept AS MATERIALIZED (SELECT item FROM singles, k, floor_ WHERE {BOUND} >= f * (1 - 1e-12)),
    items AS MATERIALIZED (SELECT * FROM every WHERE item IN (SELECT item FROM kept))"""
    for name in ("top_rule_docs_toxic", "top_rule_warm_start", "top_rule_sample_start"):
        out[name] = _best(rarer, 1, "ones", "twos").replace(CONST, "", 1)
    user_day = """WITH e AS (SELECT user_id, CAST(ts AS DATE) AS day, * EXCLUDE (user_id) FROM events),
    d AS (SELECT user_id, day, row_number() OVER () AS tid, max(CASE WHEN event_type = 'purchase' THEN 1 ELSE 0 END) AS c, 1 AS w FROM e GROUP BY user_id, day),
    u AS (SELECT tid, w, c FROM d),
    items AS (SELECT tid, 'ev=' || event_type AS item FROM e JOIN d USING (user_id, day) WHERE event_type <> 'purchase'
        UNION SELECT tid, 'kb=' || CAST(floor(TRY_CAST(json_extract_string(props, '$.k') AS INT) / 20) AS INT) FROM e JOIN d USING (user_id, day) WHERE TRY_CAST(json_extract_string(props, '$.k') AS INT) IS NOT NULL
        UNION SELECT tid, 'hb=' || CAST(floor(hour(ts) / 6) AS INT) FROM e JOIN d USING (user_id, day))"""
    out["top10_rules_user_day"] = _top(user_day, 10, "ones", "twos")
    signs = """WITH u AS (SELECT vec_id AS tid, 1 AS w, CASE WHEN label = 0 THEN 1 ELSE 0 END AS c FROM embeddings),
    items AS (SELECT tid, 'd' || lpad(CAST(pos AS VARCHAR), 2, '0') AS item FROM (SELECT vec_id AS tid, unnest(embedding) AS v, unnest(range(1, len(embedding) + 1)) AS pos FROM embeddings) WHERE v > 0)"""
    out["top_rule_bitmap_signs"] = _top(signs, 5, "ones", "twos")
    out["top_rule_trie_line"] = _best(RETURNED, 3, "ones", "twos")
    out["positive_rules_docs_toxic"] = _significant(TOXIC, "60", "ones", extra="AND CAST(n AS HUGEINT) * y > CAST(m AS HUGEINT) * x")
    out["generators_line_returnflag"] = f"""{RETURNED}{CONST}{ONES}, twos AS (SELECT a.item AS i, b.item AS j, CAST(sum(w) AS BIGINT) AS x, CAST(sum(w * c) AS BIGINT) AS y
        FROM items a JOIN items b ON a.tid = b.tid AND a.item < b.item JOIN u ON u.tid = a.tid GROUP BY a.item, b.item),
    l AS (SELECT * FROM ones UNION ALL SELECT i || '|' || j, t.x, t.y FROM twos t WHERE NOT EXISTS (SELECT 1 FROM ones o WHERE o.items IN (t.i, t.j) AND o.x = t.x AND o.y = t.y))
    SELECT {_value(chi())} FROM l, k WHERE {chi()} >= {TAU95}"""
    types = "('ty=ECONOMY'), ('ty=STANDARD'), ('ty=PROMO'), ('ty=SMALL'), ('ty=MEDIUM'), ('ty=LARGE')"
    out["all_conclusions_order_types"] = f"""WITH {ORDER_ITEMS}, n AS (SELECT count(*) AS n FROM orders), s AS (SELECT item, count(*) AS x FROM items GROUP BY item),
    c AS (SELECT item AS conclusion, x AS m FROM s WHERE item IN (SELECT * FROM (VALUES {types}))),
    y AS (SELECT c.conclusion, i.item, count(*) AS y FROM items i JOIN items e ON i.tid = e.tid JOIN c ON c.conclusion = e.item WHERE i.item <> e.item GROUP BY ALL),
    l AS (SELECT c.conclusion, s.item AS items, n, m, x, coalesce(y, 0) AS y FROM c CROSS JOIN s CROSS JOIN n LEFT JOIN y ON y.conclusion = c.conclusion AND y.item = s.item WHERE s.item <> c.conclusion)
    SELECT conclusion, items, m, x, y, round({chi()}, 6) AS value FROM l WHERE {chi()} >= 1"""
    out["top_rules_all_conclusions"] = f"""WITH {ORDER_ITEMS.replace('items AS', 'every AS')}, items AS MATERIALIZED (SELECT * FROM every WHERE regexp_matches(item, '^(ty|rf|seg)=')), o AS (SELECT count(*) AS n FROM orders),
    c AS (SELECT item AS conclusion, tid FROM items WHERE item IN ('ty=ECONOMY', 'ty=PROMO', 'rf=R')), ms AS (SELECT conclusion, count(*) AS m FROM c GROUP BY conclusion),
    sets AS (SELECT item AS items, item AS i, item AS j, tid FROM items UNION ALL SELECT a.item || '|' || b.item, a.item, b.item, a.tid FROM items a JOIN items b ON a.tid = b.tid AND a.item < b.item),
    xs AS (SELECT items, i, j, count(*) AS x FROM sets GROUP BY ALL), ys AS (SELECT conclusion, items, count(*) AS y FROM sets JOIN c USING (tid) WHERE i <> conclusion AND j <> conclusion GROUP BY ALL),
    l AS (SELECT ms.conclusion, xs.items, n, m, x, coalesce(y, 0) AS y FROM ms CROSS JOIN xs CROSS JOIN o LEFT JOIN ys ON ys.conclusion = ms.conclusion AND ys.items = xs.items WHERE i <> ms.conclusion AND j <> ms.conclusion),
    v AS (SELECT *, {chi()} AS v FROM l), t AS (SELECT min(v) AS tau FROM (SELECT v FROM v ORDER BY v DESC LIMIT 5))
    SELECT conclusion, items, m, x, y, round(v, 6) AS value FROM v, t WHERE v >= tau * (1 - 1e-12)"""
    out["multi_item_conclusion"] = f"""WITH base AS (SELECT 1), {ORDER_ITEMS.replace('items AS', 'every AS')},
    both_ AS (SELECT tid FROM every WHERE item IN ('rf=R', 'rf=A') GROUP BY tid HAVING count(DISTINCT item) = 2),
    u AS (SELECT o_orderkey AS tid, 1 AS w, CASE WHEN o_orderkey IN (SELECT tid FROM both_) THEN 1 ELSE 0 END AS c FROM orders),
    items AS (SELECT * FROM every WHERE item NOT IN ('rf=R', 'rf=A')){CONST}{ONES}{TWOS} SELECT {_value(chi())} FROM {_levels('ones', 'twos')} WHERE {chi()} >= 1"""
    out["variance_brand_totalprice"] = PRICED + _variance("brands", "r", "true", bound=True)
    out["variance_pairs_totalprice"] = out["variance_bucketed_totalprice"] = PRICED + _variance("kept", "r", "true", "ORDER BY (n * y - s * x) * (n * y - s * x) / (CAST(n AS DOUBLE) * x * (n - x)) DESC LIMIT 10", pairs=True)
    chars = f"WITH r AS (SELECT doc_id AS tid, CAST(n_chars AS DOUBLE) AS nu FROM documents), items AS (SELECT doc_id AS tid, unnest({_TOKENS}) AS item FROM documents)"
    out["variance_top_tokens_nchars"] = chars + _variance("items", "r", "x < n", "ORDER BY (n * y - s * x) * (n * y - s * x) / (CAST(n AS DOUBLE) * x * (n - x)) DESC LIMIT 5")
    cust = """WITH r AS (SELECT c_custkey AS tid, c_acctbal AS nu FROM customer), items AS (SELECT c_custkey AS tid, 'seg=' || c_mktsegment AS item FROM customer
        UNION ALL SELECT c_custkey, 'nat=' || n_name FROM customer JOIN nation ON c_nationkey = n_nationkey
        UNION ALL SELECT c_custkey, 'reg=' || r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""
    out["variance_customers"] = cust + _variance("items", "r", "true", bound=True)
    out["frequent_order_parts"] = _frequent(FREQ_PARTS, "0.002")
    out["frequent_sql_order_attrs"] = _frequent(ORDERS, "0.05")
    out["assoc_rules_order_attrs"] = f"""{ORDERS}, n AS (SELECT count(*) AS n FROM u), s AS (SELECT item, count(*) AS x FROM items GROUP BY item HAVING count(*) >= 0.05 * (SELECT n FROM n)),
    p AS (SELECT a.item AS lhs, b.item AS rhs, count(*) AS x FROM items a JOIN items b ON a.tid = b.tid AND a.item <> b.item GROUP BY ALL HAVING count(*) >= 0.05 * (SELECT n FROM n))
    SELECT lhs, rhs, p.x, round(CAST(p.x AS DOUBLE) / n, 6) AS support, round(CAST(p.x AS DOUBLE) / l.x, 6) AS confidence, round(CAST(n AS DOUBLE) * p.x / (CAST(r.x AS DOUBLE) * l.x), 6) AS lift
    FROM p JOIN s l ON l.item = lhs JOIN s r ON r.item = rhs, n WHERE CAST(p.x AS DOUBLE) / l.x >= 0.4 - 1e-12"""
    out["constrained_itemsets_retailprice"] = _frequent(FREQ_PARTS, "0.0005", "WHERE item IN (SELECT 'p=' || p_partkey FROM part WHERE p_retailprice <= 1200)")
    out["support_then_chi"] = f"{URGENT}{CONST}{ONES}{TWOS} SELECT {_value(chi())} FROM {_levels('ones', 'twos')} WHERE x >= 0.02 * n * (1 - 1e-12) AND {chi()} >= {TAU95}"
    out["support_then_chi_recall"] = f"""{URGENT}{CONST}{ONES}{TWOS}, g AS (SELECT x, n FROM {_levels('ones', 'twos')} WHERE {chi()} >= {TAU95}), a AS (SELECT count(*) FILTER (x >= 0.02 * n * (1 - 1e-12)) AS f, count(*) AS t FROM g)
    SELECT f AS n_found, t AS n_truth, f AS n_common, round(f / CAST(t AS DOUBLE), 6) AS recall, round(CASE WHEN f > 0 THEN 1.0 END, 6) AS precision FROM a"""
    out["collective_pairs"] = f"""{ORDERS}, n AS (SELECT CAST(count(*) AS DOUBLE) AS n FROM u), s AS (SELECT item, count(*) AS x FROM items GROUP BY item),
    p AS (SELECT a.item AS i, b.item AS j, count(*) AS x FROM items a JOIN items b ON a.tid = b.tid AND a.item < b.item GROUP BY ALL),
    q AS (SELECT i || '|' || j AS items, p.x, l.x + r.x - p.x AS any_of, (l.x + r.x - p.x) / n - p.x / n AS v, 1 - (l.x / n) * (r.x / n) - (1 - l.x / n) * (1 - r.x / n) AS ev FROM p JOIN s l ON l.item = i JOIN s r ON r.item = j, n)
    SELECT items, x, any_of, round((1 - v) * ev / ((1 - ev) * v), 6) AS strength FROM q WHERE (1 - v) * ev / ((1 - ev) * v) >= 1"""
    out["border_line_attrs"] = _border(f"{RETURNED}{ONES}{TWOS}")
    out["best_quantity_range"] = f"""WITH b AS (SELECT CAST(floor(l_quantity / 5) AS BIGINT) AS b, count(*) AS x, sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS y FROM lineitem GROUP BY 1),
    k AS (SELECT sum(x) AS n, sum(y) AS m FROM b), l AS (SELECT p.b AS lo, q.b AS hi, (SELECT sum(x) FROM b WHERE b BETWEEN p.b AND q.b) AS x, (SELECT sum(y) FROM b WHERE b BETWEEN p.b AND q.b) AS y FROM b p JOIN b q ON p.b <= q.b)
    SELECT lo, hi, CAST(x AS BIGINT) AS x, CAST(y AS BIGINT) AS y, round({chi()}, 6) AS value FROM l, k"""
    out["best_quantity_discount_region"] = f"""WITH g AS (SELECT CAST(floor(l_quantity / 10) AS BIGINT) AS a, CAST(floor(round(l_discount * 100) / 2) AS BIGINT) AS b, count(*) AS x, sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS y FROM lineitem GROUP BY 1, 2),
    k AS (SELECT sum(x) AS n, sum(y) AS m FROM g), aa AS (SELECT DISTINCT a FROM g), bb AS (SELECT DISTINCT b FROM g),
    l AS (SELECT p.a AS a_lo, q.a AS a_hi, r.b AS b_lo, s.b AS b_hi, sum(x) AS x, sum(y) AS y FROM aa p JOIN aa q ON p.a <= q.a CROSS JOIN bb r JOIN bb s ON r.b <= s.b JOIN g ON g.a BETWEEN p.a AND q.a AND g.b BETWEEN r.b AND s.b GROUP BY 1, 2, 3, 4)
    SELECT a_lo, a_hi, b_lo, b_hi, CAST(x AS BIGINT) AS x, CAST(y AS BIGINT) AS y, round({chi()}, 6) AS value FROM l, k"""
    out["cube_itemsets_line_attrs"] = """WITH t AS (SELECT l_linestatus AS ls, CAST(floor(l_quantity / 10) AS INT) AS qb, year(l_shipdate) AS yr, CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END AS c FROM lineitem)
    SELECT concat_ws('|', CASE WHEN grouping(ls) = 0 THEN 'l_linestatus=' || ls END, CASE WHEN grouping(qb) = 0 THEN 'qb=' || qb END, CASE WHEN grouping(yr) = 0 THEN 'yr=' || yr END) AS items, count(*) AS x, CAST(sum(c) AS BIGINT) AS y
    FROM t GROUP BY CUBE (ls, qb, yr) HAVING grouping(ls) + grouping(qb) + grouping(yr) < 3"""
    out["level_trace_docs_toxic"] = f"""{TOXIC}{CONST}{ONES}, p1 AS (SELECT * FROM ones, k WHERE {BOUND} >= 100),
    q2 AS (SELECT a.item, b.item, CAST(sum(w) AS BIGINT) AS x, CAST(sum(w * c) AS BIGINT) AS y FROM items a JOIN items b ON a.tid = b.tid AND a.item < b.item JOIN u ON u.tid = a.tid
        WHERE a.item IN (SELECT items FROM p1) AND b.item IN (SELECT items FROM p1) GROUP BY a.item, b.item),
    p2 AS (SELECT * FROM q2, k WHERE {BOUND} >= 100), t AS (
    SELECT 1 AS level, (SELECT count(*) FROM ones) AS q_logical, (SELECT count(*) FROM ones) AS q_counted, (SELECT count(*) FROM p1) AS p_size, (SELECT min(y) FROM ones) AS yq, (SELECT min(y) FROM p1) AS yp
    UNION ALL SELECT 2, (SELECT count(*) * (count(*) - 1) // 2 FROM p1), (SELECT count(*) FROM q2), (SELECT count(*) FROM p2), (SELECT min(y) FROM q2), (SELECT min(y) FROM p2))
    SELECT level, q_logical, q_counted, p_size, round(coalesce(yq, 0) / CAST(n AS DOUBLE), 6) AS min_support_q, round(coalesce(yp, 0) / CAST(n AS DOUBLE), 6) AS min_support_p FROM t, k WHERE level = 1 OR (SELECT count(*) FROM p1) > 0"""
    sessions = """WITH o AS (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events),
    s AS (SELECT *, sum(CASE WHEN before IS NULL OR ts >= before + INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS no FROM o)
    SELECT user_id, min(ts) AS start, array_to_string(list_sort(list_distinct(list(event_type))), '|') AS items, count(*) AS n_events FROM s GROUP BY user_id, no"""
    out["session_baskets_events"] = sessions
    fine = "CASE WHEN m > 0 AND m < n THEN coalesce(n * " + diff() + " * " + diff() + " / nullif(CAST(x AS DOUBLE) * (n - x) * m * (n - m), 0), 0) END"
    out["tumbling_contingency_events"] = f"""WITH e AS (SELECT date_trunc('day', ts) AS start, event_type, CASE WHEN event_type = 'purchase' THEN 1 ELSE 0 END AS c, CAST(floor(value / 50) AS BIGINT) AS vb FROM events),
    l AS (SELECT start, w.itemset, count(*) AS n, CAST(sum(c) AS BIGINT) AS m, CAST(sum(h) AS BIGINT) AS x, CAST(sum(h * c) AS BIGINT) AS y FROM (
        SELECT start, c, w, w.h AS h FROM (SELECT start, c, unnest([{{'itemset': 'ev=purchase', 'h': CAST(event_type = 'purchase' AS INT)}}, {{'itemset': 'ev=view', 'h': CAST(event_type = 'view' AS INT)}}, {{'itemset': 'vb=0', 'h': CAST(vb = 0 AS INT)}}]) AS w FROM e)) GROUP BY start, w.itemset)
    SELECT start, itemset, n, m, x, y, round({fine}, 6) AS chi2 FROM l"""
    out["sql_functions_order_priority"] = f"{URGENT}{CONST}{ONES} SELECT items, round({chi()}, 6) AS chi2, round(CASE WHEN x > 0 AND x < n THEN {diff()} / sqrt(CAST(x AS DOUBLE) * (n - x) * m * (n - m)) ELSE 0 END, 6) AS phi, round({GINI}, 6) AS gini, round({BOUND}, 6) AS bound FROM ones, k"
    conv = f"""WITH u AS (SELECT conv_id AS tid, 1 AS w, max(CASE WHEN role = 'system' THEN 1 ELSE 0 END) AS c FROM conversations GROUP BY conv_id),
    items AS (SELECT DISTINCT conv_id AS tid, item FROM (SELECT conv_id, unnest({_TOKENS}) AS item FROM conversations UNION ALL SELECT conv_id, 'role=' || role FROM conversations) WHERE item <> 'role=system')"""
    out["significant_rules_replicated"] = f"""{URGENT}{CONST.replace('sum(w)', '10 * sum(w)').replace('sum(w * c)', '10 * sum(w * c)')}{ONES.replace('sum(w)', '10 * sum(w)').replace('sum(w * c)', '10 * sum(w * c)')}{TWOS.replace('sum(w)', '10 * sum(w)').replace('sum(w * c)', '10 * sum(w * c)')}
    SELECT {_value(chi())} FROM {_levels('ones', 'twos')} WHERE {chi()} >= 10 * {TAU95}"""
    out["strict_top_rule_line_returnflag"] = f"{RETURNED}{CONST}{ONES}{TWOS}{THREES} SELECT round(max({chi()}), 6) AS value FROM {_levels('ones', 'twos', 'threes')}"
    out["all_measures_order_priority"] = f"{URGENT}{CONST}{ONES}{TWOS} SELECT {_value(chi())}, round({PHI}, 6) AS phi, round({GINI}, 6) AS gini, round({ENTROPY}, 6) AS entropy FROM {_levels('ones', 'twos')} WHERE {chi()} >= {TAU95}"
    out["expected_cells_order_priority"] = f"""{URGENT}{CONST}{ONES} SELECT items, round(CAST(y AS DOUBLE), 6) AS seen_with_c, round(CAST(x AS DOUBLE) * m / n, 6) AS expected_with_c,
        round(CAST(x - y AS DOUBLE), 6) AS seen_without_c, round(CAST(x AS DOUBLE) * (n - m) / n, 6) AS expected_without_c, round(CAST(m - y AS DOUBLE), 6) AS seen_absent_c, round(CAST(n - x AS DOUBLE) * m / n, 6) AS expected_absent_c,
        round(CAST(n - m - x + y AS DOUBLE), 6) AS seen_absent, round(CAST(n - x AS DOUBLE) * (n - m) / n, 6) AS expected_absent FROM ones, k"""
    promo = f"""WITH {ORDER_ITEMS}, o AS (SELECT CAST(count(*) AS DOUBLE) AS n FROM orders), s AS (SELECT item, count(*) AS x FROM items GROUP BY item), t AS (SELECT tid FROM items WHERE item = 'ty=PROMO'),
    p AS (SELECT i.item, s.x, (SELECT count(*) FROM t) AS m, sum(CASE WHEN i.tid IN (SELECT tid FROM t) THEN 1 ELSE 0 END) AS y FROM items i JOIN s USING (item) WHERE item <> 'ty=PROMO' GROUP BY i.item, s.x),
    q AS (SELECT *, (x + m - 2 * y) / n AS v, 1 - (x / n) * (m / n) - (1 - x / n) * (1 - m / n) AS ev, {chi()} AS value FROM p, o),
    f AS (SELECT y > 0 AND (1 - v) * ev / ((1 - ev) * v) >= 1 AS strong, value >= {TAU95} AS rule FROM q)"""
    out["collective_against_bound"] = promo.replace("CAST(n AS HUGEINT)", "CAST(n AS DOUBLE)").replace("CAST(m AS HUGEINT)", "CAST(m AS DOUBLE)") + " SELECT count(*) FILTER (strong) AS n_found, count(*) FILTER (rule) AS n_truth, count(*) FILTER (strong AND rule) AS n_common FROM f"
    out["border_sizes_line_attrs"] = f"SELECT n_points, (SELECT count(*) FROM ({_border(f'{RETURNED}{ONES}{TWOS}')})) AS n_border FROM ({RETURNED}{ONES}{TWOS} SELECT count(*) AS n_points FROM (SELECT x, y FROM ones UNION SELECT x, y FROM twos))"
    out["tightness_line_returnflag"] = f"""{RETURNED}{CONST}{ONES}, pairs AS (SELECT a.item AS i, b.item AS j, CAST(sum(w) AS BIGINT) AS x, CAST(sum(w * c) AS BIGINT) AS y FROM items a JOIN items b ON a.tid = b.tid AND a.item < b.item JOIN u ON u.tid = a.tid GROUP BY a.item, b.item),
    v AS (SELECT i, j, {chi()} AS value FROM pairs, k WHERE {chi()} >= 1), w AS (SELECT i AS items, value FROM v UNION ALL SELECT j, value FROM v), b AS (SELECT items, {BOUND} AS bound FROM ones, k WHERE {chi()} >= 1)
    SELECT items, round(bound, 6) AS bound, round(max(value), 6) AS best, round(bound - max(value), 6) AS slack FROM b JOIN w USING (items) GROUP BY items, bound"""
    page = r"""WITH u AS (SELECT page_id AS tid, 1 AS w, CASE WHEN contains(html, 'lang="en"') THEN 1 ELSE 0 END AS c FROM pages),
    items AS (SELECT DISTINCT page_id AS tid, 'tag=' || unnest(regexp_extract_all(html, '<([a-z]+[0-9]?)[ >]', 1)) AS item FROM pages
        UNION SELECT page_id, 'host=' || regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) FROM pages UNION SELECT page_id, 'scheme=' || regexp_extract(url, '^([a-z]+):', 1) FROM pages)"""
    out["rules_pages"] = _significant(page, "0.5", "ones")
    leak = f"""WITH u AS (SELECT doc_id AS tid, 1 AS w, max(CASE WHEN b.text IS NOT NULL THEN 1 ELSE 0 END) AS c FROM documents d LEFT JOIN benchmark b ON contains(d.text, b.text) GROUP BY doc_id),
    items AS (SELECT doc_id AS tid, unnest({_TOKENS}) AS item FROM documents)"""
    out["rules_benchmarked"] = _significant(leak, "30", "ones")
    out["rules_conversations"] = _significant(conv, "8", "ones")
    return out
