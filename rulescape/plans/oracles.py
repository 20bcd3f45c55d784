"""SQL that says the same as the queries, for another engine: mining, rule space, history and answers from raw tables."""

from __future__ import annotations

_ORDERS = """
lines AS (
  SELECT DISTINCT o_orderkey AS txn, o_orderdate AS ts, {item} AS item
  FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey
)"""

#: Baskets of each workload as common table expressions ending in b(period_id, txn, item).
BASKETS = {
    "w1": _ORDERS.format(item="p_brand") + """,
placed AS (SELECT txn, ntile(10) OVER (ORDER BY ts, txn) AS period_id FROM (SELECT DISTINCT txn, ts FROM lines)),
b AS (SELECT CAST(period_id AS INTEGER) AS period_id, txn, item FROM lines JOIN placed USING (txn))""",
    "w2": _ORDERS.format(item="p_type") + """,
placed AS (SELECT txn, ntile(5) OVER (ORDER BY ts, txn) AS period_id FROM (SELECT DISTINCT txn, ts FROM lines)),
b AS (SELECT CAST(period_id AS INTEGER) AS period_id, txn, item FROM lines JOIN placed USING (txn))""",
    "w3": _ORDERS.format(item="p_brand || '/' || p_type") + """,
placed AS (SELECT txn, ntile(5) OVER (ORDER BY ts, txn) AS period_id FROM (SELECT DISTINCT txn, ts FROM lines)),
b AS (SELECT CAST(period_id AS INTEGER) AS period_id, txn, item FROM lines JOIN placed USING (txn))""",
    "w5": """
b AS (
  SELECT DISTINCT CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) // 7 + 1 AS INTEGER) AS period_id,
    CAST(user_id AS VARCHAR) || '/' || CAST(CAST(ts AS DATE) AS VARCHAR) AS txn, event_type AS item
  FROM events WHERE event_type IS NOT NULL
)""",
    "w6": _ORDERS.format(item="p_type") + """,
b AS (
  SELECT CAST((year(ts) * 12 + month(ts)) - min(year(ts) * 12 + month(ts)) OVER () + 1 AS INTEGER) AS period_id, txn, item FROM lines
)""",
    "w3b": _ORDERS.replace("o_orderdate AS ts", "o_orderdate AS ts, o_custkey AS cust").format(item="p_brand") + """,
placed AS (SELECT txn AS o, ntile(5) OVER (ORDER BY ts, txn) AS period_id FROM (SELECT DISTINCT txn, ts FROM lines)),
b AS (SELECT DISTINCT CAST(period_id AS INTEGER) AS period_id, cust AS txn, item FROM lines JOIN placed ON txn = o)""",
    "w4": """
docs AS (SELECT doc_id, ntile(10) OVER (ORDER BY doc_id) AS period_id, list_distinct(regexp_extract_all(lower(text), '[a-z]+')) AS items FROM documents),
b AS (SELECT CAST(period_id AS INTEGER) AS period_id, doc_id AS txn, unnest(items) AS item FROM docs)""",
    "w8": """
known AS (SELECT doc_id, max(quality) AS q, max(toxic) AS t FROM labels GROUP BY doc_id),
docs AS (
  SELECT doc_id, ntile(10) OVER (ORDER BY doc_id) AS period_id, list_distinct(list_concat(coalesce(regexp_extract_all(lower(text), '[a-z]+'), []),
    list_filter(['lang=' || lang, 'source=' || source, 'quality=' || q, 'toxic=' || t], lambda x: x IS NOT NULL))) AS items
  FROM documents LEFT JOIN known USING (doc_id)
),
b AS (SELECT CAST(period_id AS INTEGER) AS period_id, doc_id AS txn, unnest(items) AS item FROM docs)""",
    "w9": """
turns AS (SELECT conv_id, unnest(list_concat(['role=' || role], coalesce(regexp_extract_all(lower(text), '[a-z]+'), []))) AS item FROM conversations),
placed AS (SELECT conv_id, ntile(5) OVER (ORDER BY conv_id) AS period_id FROM (SELECT DISTINCT conv_id FROM conversations)),
b AS (SELECT DISTINCT CAST(period_id AS INTEGER) AS period_id, conv_id AS txn, item FROM turns JOIN placed USING (conv_id) WHERE item IS NOT NULL)""",
    "w7": """
placed AS (SELECT o_orderkey, ntile(10) OVER (ORDER BY o_orderdate, o_orderkey) AS period_id FROM orders),
b AS (
  SELECT CAST(period_id AS INTEGER) AS period_id, o_orderkey AS txn, unnest(['pri=' || o_orderpriority, 'st=' || o_orderstatus, 'seg=' || c_mktsegment, 'reg=' || r_name]) AS item
  FROM orders JOIN placed USING (o_orderkey) JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
)""",
}


BASKETS["w1b"], BASKETS["w4b"] = BASKETS["w1"], BASKETS["w4"]


def sets(name: str, theta: float, max_len: int) -> str:
    """Common table expressions p(period_id, n), sets(period_id, items, cnt)."""
    parts = [BASKETS[name], "p AS (SELECT period_id, count(DISTINCT txn) AS n FROM b GROUP BY period_id)"]
    bar = f"CAST(count(*) AS DOUBLE) / any_value(n) >= CAST({theta} AS DOUBLE)"
    parts.append(f"s1 AS (SELECT period_id, [item] AS items, count(*) AS cnt FROM b JOIN p USING (period_id) GROUP BY period_id, item HAVING {bar})")
    parts.append("f AS MATERIALIZED (SELECT b.period_id, b.txn, b.item FROM b JOIN s1 ON b.period_id = s1.period_id AND s1.items[1] = b.item)")
    parts.append("o1 AS (SELECT period_id, txn, [item] AS items, item AS last FROM f)")
    for k in range(2, max_len + 1):
        parts.append(f"o{k} AS (SELECT o.period_id, o.txn, list_append(o.items, f.item) AS items, f.item AS last FROM o{k - 1} o JOIN f ON o.period_id = f.period_id AND o.txn = f.txn AND f.item > o.last)")
        parts.append(f"s{k} AS (SELECT period_id, items, count(*) AS cnt FROM o{k} JOIN p USING (period_id) GROUP BY period_id, items HAVING {bar})")
    union = " UNION ALL ".join(f"SELECT period_id, items, cnt FROM s{k}" for k in range(1, max_len + 1))
    parts.append(f"sets AS MATERIALIZED ({union})")
    return ",\n".join(parts)


def rules(name: str, theta: float, lam: float, max_len: int) -> str:
    """The same, and rules(period_id, rule_key, antecedent, consequent, z_cnt, x_cnt, n, support, confidence)."""
    return (
        sets(name, theta, max_len)
        + f""",
split AS MATERIALIZED (
  SELECT period_id, cnt, list_filter(items, lambda x, i: (m >> (i - 1)) & 1 = 1) AS antecedent, list_filter(items, lambda x, i: (m >> (i - 1)) & 1 = 0) AS consequent
  FROM sets, unnest(range(1, CAST(pow(2, len(items)) - 1 AS BIGINT))) AS r(m)
),
rules AS MATERIALIZED (
  SELECT split.period_id, array_to_string(antecedent, '|') || '=>' || array_to_string(consequent, '|') AS rule_key, antecedent, consequent,
    split.cnt AS z_cnt, sets.cnt AS x_cnt, p.n, CAST(split.cnt AS DOUBLE) / p.n AS support, CAST(split.cnt AS DOUBLE) / sets.cnt AS confidence
  FROM split JOIN sets ON split.period_id = sets.period_id AND split.antecedent = sets.items JOIN p ON p.period_id = split.period_id
  WHERE CAST(split.cnt AS DOUBLE) / sets.cnt >= CAST({lam} AS DOUBLE)
)"""
    )


LOCATIONS = "loc AS (SELECT period_id, support, confidence, count(*) AS n_rules FROM rules GROUP BY period_id, support, confidence)"
CUTS = "cut AS (SELECT DISTINCT a.period_id, least(a.support, b.support) AS cut_s, least(a.confidence, b.confidence) AS cut_c FROM loc a JOIN loc b ON a.period_id = b.period_id)"
CORNERS = """below AS (
  SELECT cut.period_id, cut_s, cut_c, least(support, cut_s) AS s, max(least(confidence, cut_c)) AS c
  FROM cut JOIN loc ON cut.period_id = loc.period_id WHERE NOT (support >= cut_s AND confidence >= cut_c) GROUP BY ALL
), stair AS (
  SELECT * FROM below QUALIFY coalesce(c > max(c) OVER (PARTITION BY period_id, cut_s, cut_c ORDER BY s DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), true)
), step AS (
  SELECT *, coalesce(lag(s) OVER w, 0) AS prior, lead(s) OVER w IS NULL AS final FROM stair WINDOW w AS (PARTITION BY period_id, cut_s, cut_c ORDER BY s)
), corner AS (
  SELECT period_id, cut_s, cut_c, CAST(prior AS DOUBLE) AS s, c FROM step WHERE prior < cut_s AND c < cut_c
  UNION ALL SELECT period_id, cut_s, cut_c, s, CAST(0 AS DOUBLE) FROM step WHERE final AND s < cut_s AND 0 < cut_c
  UNION ALL SELECT period_id, cut_s, cut_c, CAST(0 AS DOUBLE), CAST(0 AS DOUBLE) FROM cut ANTI JOIN below USING (period_id, cut_s, cut_c)
)"""


def dense(value: str, low: int | None = None, high: int | None = None) -> str:
    """grid(rule_key, period_id, v): a value of every rule in every period, absent ones as 0."""
    span = f"WHERE p.period_id BETWEEN {low} AND {high}" if low else ""
    return f"grid AS (SELECT k.rule_key, p.period_id, CAST(coalesce(r.{value}, 0) AS DOUBLE) AS v FROM (SELECT DISTINCT rule_key FROM rules) k CROSS JOIN p LEFT JOIN rules r ON r.rule_key = k.rule_key AND r.period_id = p.period_id {span})"


def encoded(source: str = "grid", place: str = "period_id") -> str:
    """SELECT of rule_key, bits, vals over one segment."""
    return f"""SELECT rule_key, CAST(sum(CAST(1 AS BIGINT) << CAST({place} - 1 AS INTEGER)) AS BIGINT) AS bits,
  array_to_string(list(printf('%.9f', v) ORDER BY {place}), ',') AS vals
FROM (SELECT *, lag(v) OVER (PARTITION BY rule_key ORDER BY {place}) AS before FROM {source}) WHERE before IS NULL OR before <> v GROUP BY rule_key"""


def measured(s: float, c: float, low: int, high: int, keys: str) -> str:
    """Q1 rows with measures: rule_key, label, support, confidence, valid, coverage, stability, sd_support, sd_confidence."""
    return f"""traj AS (
  SELECT k.rule_key, p.period_id, coalesce(r.support, 0) AS v, coalesce(r.confidence, 0) AS w, r.support, r.confidence,
    coalesce(r.support >= CAST({s} AS DOUBLE) AND r.confidence >= CAST({c} AS DOUBLE), false) AS valid
  FROM ({keys}) k CROSS JOIN p LEFT JOIN rules r ON r.rule_key = k.rule_key AND r.period_id = p.period_id WHERE p.period_id BETWEEN {low} AND {high}
), moved AS (
  SELECT *, CASE WHEN lag(v) OVER (PARTITION BY rule_key ORDER BY period_id) <> v THEN 1 ELSE 0 END AS change FROM traj
), rated AS (
  SELECT rule_key, CAST(count(*) FILTER (valid) AS DOUBLE) / {high - low + 1} AS coverage,
    {"CAST(1 AS DOUBLE)" if high == low else f"1 - CAST(sum(change) AS DOUBLE) / {high - low}"} AS stability,
    round(stddev_pop(v), 9) AS sd_support, round(stddev_pop(w), 9) AS sd_confidence FROM moved GROUP BY rule_key
)
SELECT rule_key, CAST(period_id AS VARCHAR) AS label, support, confidence, valid, coverage, stability, sd_support, sd_confidence
FROM traj JOIN rated USING (rule_key) WHERE support IS NOT NULL"""
