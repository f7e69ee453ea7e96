"""DuckDB statements that state the queries' results on their own, with transactions as bit masks."""

from __future__ import annotations

from profilefold.functions.smoothing import LAMBDA

_TX = """
long AS MATERIALIZED (SELECT DISTINCT l_orderkey AS tid, {column} AS item FROM lineitem LEFT JOIN part ON l_partkey = p_partkey WHERE {column} IS NOT NULL),
total AS MATERIALIZED (SELECT count(DISTINCT l_orderkey) AS total FROM lineitem),
dict AS MATERIALIZED (SELECT CAST(row_number() OVER (ORDER BY n DESC, item) AS INT) AS item_id, item, n FROM (SELECT item, count(*) AS n FROM long GROUP BY item)),
kept AS MATERIALIZED (SELECT item_id, item, n FROM dict, total WHERE n > {xi} * total),
types AS MATERIALIZED (SELECT mask, count(*) AS w FROM (SELECT tid, bit_or(CAST(1 AS BIGINT) << (item_id - 1)) AS mask FROM long JOIN kept USING (item) GROUP BY tid) GROUP BY mask)"""


def _items(mask: str, most: int = 64) -> str:
    return f"array_to_string(list_filter(range(1, {most}), lambda i: {mask} & (CAST(1 AS BIGINT) << (i - 1)) <> 0), ' ')"


#: Profiles and estimates of pats(p, n, len, sup, items, gid), of types(mask, w), ids(i, b) and total.
_MODEL = """held AS MATERIALIZED (SELECT gid, mask, w FROM types, (SELECT DISTINCT gid FROM pats) g WHERE EXISTS (SELECT 1 FROM pats q WHERE q.gid = g.gid AND mask & p = p)),
heads AS MATERIALIZED (SELECT gid, chi, n, n / (SELECT CAST(total AS DOUBLE) FROM total) AS rho, members FROM
  (SELECT gid, bit_or(p) AS chi, count(*) AS members FROM pats GROUP BY gid) JOIN (SELECT gid, sum(w) AS n FROM held GROUP BY gid) USING (gid)),
theta AS MATERIALIZED (SELECT h.gid, x.i, y.i AS j, coalesce(sum(w) FILTER (mask & x.b <> 0 AND mask & y.b <> 0), 0) AS n,
  coalesce(sum(w) FILTER (mask & x.b <> 0 AND mask & y.b <> 0), 0) / any_value(CAST(h.n AS DOUBLE)) AS p
  FROM heads h JOIN ids x ON chi & x.b <> 0 JOIN ids y ON chi & y.b <> 0 AND y.i >= x.i JOIN held USING (gid) GROUP BY h.gid, x.i, y.i),
bg AS MATERIALIZED (SELECT x.i, y.i AS j, sum(w) FILTER (mask & x.b <> 0 AND mask & y.b <> 0) / (SELECT CAST(total AS DOUBLE) FROM total) AS u
  FROM ids x JOIN ids y ON y.i >= x.i, types GROUP BY x.i, y.i HAVING sum(w) FILTER (mask & x.b <> 0 AND mask & y.b <> 0) > 0),
covers AS MATERIALIZED (SELECT p, items, sup, len, h.gid, rho, bit_count(chi) AS d, pats.gid AS own FROM pats JOIN heads h ON chi & p = p),
joint AS MATERIALIZED (SELECT t.gid, t.i, t.j, a.p AS pi, b.p AS pj, t.p AS p11, a.p - t.p AS p10, b.p - t.p AS p01, 1 - a.p - b.p + t.p AS p00
  FROM theta t JOIN theta a ON a.gid = t.gid AND a.i = t.i AND a.j = t.i JOIN theta b ON b.gid = t.gid AND b.i = t.j AND b.j = t.j WHERE t.i < t.j),
indep AS MATERIALIZED (SELECT c.gid, c.p, any_value(rho) * product(t.p) AS s FROM covers c JOIN ids ON c.p & b <> 0 JOIN theta t ON t.gid = c.gid AND t.i = ids.i AND t.j = ids.i GROUP BY c.gid, c.p),
steps AS MATERIALIZED (SELECT c.gid, c.p, rho, ids.i, t.p AS pi, lag(ids.i) OVER w AS before, lag(t.p) OVER w AS p_before FROM covers c JOIN ids ON c.p & b <> 0
  JOIN theta t ON t.gid = c.gid AND t.i = ids.i AND t.j = ids.i WINDOW w AS (PARTITION BY c.gid, c.p ORDER BY ids.i)),
chain AS MATERIALIZED (SELECT s.gid, s.p, any_value(rho) * product(CASE WHEN before IS NULL THEN pi ELSE t.p / p_before END) AS s FROM steps s LEFT JOIN theta t ON t.gid = s.gid AND t.i = before AND t.j = s.i GROUP BY s.gid, s.p)"""

_TYPE = "WITH RECURSIVE " + _TX.format(column="p_type", xi=0) + f""",
masks AS MATERIALIZED (SELECT p FROM range(1, 64) r(p)),
freq AS MATERIALIZED (SELECT p, sum(w) AS n FROM masks, types WHERE mask & p = p GROUP BY p HAVING sum(w) > 0.004 * (SELECT total FROM total)),
pats AS MATERIALIZED (SELECT p, n, bit_count(p) AS len, n / (SELECT CAST(total AS DOUBLE) FROM total) AS sup, {_items('p', 7)} AS items,
  list_min(list_filter(range(1, 7), lambda i: p & (1 << (i - 1)) <> 0)) AS gid
  FROM freq a WHERE NOT EXISTS (SELECT 1 FROM freq b WHERE b.p & a.p = a.p AND b.p <> a.p AND b.n = a.n)),
ids AS MATERIALIZED (SELECT CAST(i AS INT) AS i, CAST(1 << (i - 1) AS BIGINT) AS b FROM range(1, 7) r(i)),
""" + _MODEL

_ERRORS = _TYPE + """,
best AS (SELECT 'indep' AS method, p, max(s) AS s FROM indep GROUP BY p UNION ALL SELECT 'chain', p, max(s) FROM chain GROUP BY p),
errors AS (SELECT method, len, abs(s - sup) / sup AS e, (s - sup) / sup AS signed FROM best JOIN pats USING (p))"""

def _levels(deepest: int) -> str:
    """freq(p, len, n): frequent masks by level up to ``deepest`` items, of bits(i, b), types(mask, w) and least(n).

    A level extends the one before by a later item; the last must come out empty where nothing caps the length.
    """
    first = "f1 AS MATERIALIZED (SELECT b AS p, i AS last, sum(w) AS n FROM bits JOIN types ON mask & b = b GROUP BY b, i HAVING sum(w) >= (SELECT n FROM least))"
    more = [
        f"""f{k} AS MATERIALIZED (SELECT c.p, any_value(c.last) AS last, sum(w) AS n FROM (SELECT f.p | b AS p, i AS last FROM f{k - 1} f JOIN bits ON i > f.last) c JOIN types ON mask & c.p = c.p
  GROUP BY c.p HAVING sum(w) >= (SELECT n FROM least))"""
        for k in range(2, deepest + 1)
    ]
    union = " UNION ALL ".join(f"SELECT p, {k} AS len, CAST(n AS BIGINT) AS n FROM f{k}" for k in range(1, deepest + 1))
    return ",\n".join([first, *more, f"freq AS MATERIALIZED ({union})"])


_WORDS = r"list_distinct(list_filter(string_split_regex(lower(coalesce({text}, '')), '[^\p{{L}}]+'), lambda x: x <> ''))"


def _word_rows(table: str, tid: str, text: str) -> str:
    return f"SELECT DISTINCT tid, unnest(ws) AS item FROM (SELECT {tid} AS tid, {_WORDS.format(text=text)} AS ws FROM {table})", f"SELECT count(DISTINCT {tid}) FROM {table}"


_SIGN = "CASE WHEN {c} < 0 THEN 'balance=neg' ELSE 'balance=pos' END"
_ATTR_TOKENS = """['flag=' || l_returnflag, 'line=' || l_linestatus, 'status=' || o_orderstatus, 'priority=' || o_orderpriority, 'segment=' || c_mktsegment, 'region=' || n_regionkey, 'type=' || p_type,
  'discount=' || CAST(floor(l_discount / 0.03) AS BIGINT), 'tax=' || CAST(floor(l_tax / 0.03) AS BIGINT), 'quantity=' || CAST(floor(l_quantity / 10.0) AS BIGINT), 'price=' || CAST(floor(l_extendedprice / 20000.0) AS BIGINT),
  'size=' || CAST(floor(p_size / 10.0) AS BIGINT), 'shipped=' || year(l_shipdate), 'ordered=' || year(o_orderdate), CASE WHEN c_acctbal < 0 THEN 'balance=neg' ELSE 'balance=pos' END]"""
_ATTRS = f"SELECT list_sort(list_distinct(list_filter({_ATTR_TOKENS}, lambda x: x IS NOT NULL))) AS t FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey"
_LINES = "(SELECT doc_id || ':' || pos AS tid, line FROM (SELECT doc_id, unnest(ls) AS line, unnest(range(len(ls))) AS pos FROM (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents WHERE text IS NOT NULL)))"


def _of_lists(rows: str) -> tuple[str, str]:
    """Transactions from token lists (column t) that have no id of their own."""
    return f"SELECT k AS tid, unnest(t) AS item FROM (SELECT row_number() OVER () AS k, t FROM ({rows}))", f"SELECT count(*) FROM ({rows})"


def _order_rows(column: str) -> tuple[str, str]:
    return f"SELECT DISTINCT l_orderkey AS tid, {column} AS item FROM lineitem LEFT JOIN part ON l_partkey = p_partkey WHERE {column} IS NOT NULL", "SELECT count(DISTINCT l_orderkey) FROM lineitem"


#: Workload: rows (tid, item) and number of transactions, threshold, longest pattern, levels to mine.
_WORKLOADS = {
    "docs": (*_word_rows("documents", "doc_id", "text"), 0.4, None, 9),
    "lines": (*_word_rows(_LINES, "tid", "line"), 0.05, 6, 7),
    "attrs": (*_of_lists(_ATTRS), 0.1, None, 5),
    "brand": (*_order_rows("p_brand"), 0.004, None, 7),
    "name": (*_order_rows("p_name"), 0.002, None, 6),
    "user_keys": ("SELECT DISTINCT user_id AS tid, json_extract_string(props, '$.k') AS item FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL", "SELECT count(DISTINCT user_id) FROM events", 0.2, 3, 4),
    "page_words": (*_word_rows("(SELECT page_id, regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>|<[^>]*>|&[a-z]+;', ' ', 'g') AS bare FROM pages)", "page_id", "bare"), 0.5, 4, 5),
    "talk": (*_word_rows("conversations", "conv_id", "text"), 0.5, 4, 5),
    "signs": (*_of_lists("SELECT list_transform(range(24), lambda k: k || CASE WHEN embedding[k + 1] >= 0 THEN '+' ELSE '-' END) AS t FROM embeddings"), 0.25, None, 4),
    "suppliers": (*_of_lists(f"SELECT ['nation=' || n_name, 'region=' || r_name, {_SIGN.format(c='s_acctbal')}] AS t FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"), 0.01, None, 4),
    "bench_words": (*_word_rows("benchmark", "item_id", "text"), 0.1, 3, 4),
}


def _workload(name: str) -> str:
    """freq, and total, of a workload; masks have 128 bits."""
    rows, total, xi, most, deepest = _WORKLOADS[name]
    one = "CAST(1 AS HUGEINT)"
    return f"""WITH long AS MATERIALIZED ({rows}), total AS MATERIALIZED (SELECT ({total}) AS total),
least AS MATERIALIZED (SELECT CAST(floor(CAST({xi} AS DECIMAL(9, 4)) * total) AS BIGINT) + 1 AS n FROM total),
counts AS MATERIALIZED (SELECT item, count(*) AS n FROM long GROUP BY item HAVING count(*) >= (SELECT n FROM least)),
bits AS MATERIALIZED (SELECT CAST(row_number() OVER (ORDER BY n DESC, item) AS INT) AS i, item, {one} << CAST(row_number() OVER (ORDER BY n DESC, item) - 1 AS HUGEINT) AS b FROM counts),
types AS MATERIALIZED (SELECT mask, count(*) AS w FROM (SELECT tid, bit_or(b) AS mask FROM long JOIN bits USING (item) GROUP BY tid) GROUP BY mask),
{_levels(deepest)}"""


def _closed_of(name: str) -> str:
    most = _WORKLOADS[name][3]
    shown = "array_to_string(list_filter(range(1, 128), lambda i: (a.p >> CAST(i - 1 AS HUGEINT)) & CAST(1 AS HUGEINT) <> 0), ' ')"
    cap = f"a.len <= {most} AND " if most else ""
    return _workload(name) + f"""
SELECT {shown} AS items, CAST(len AS INT) AS len, n, round(n / total, 8) AS sup FROM freq a, total
WHERE {cap}NOT EXISTS (SELECT 1 FROM freq b WHERE b.n = a.n AND b.len = a.len + 1 AND b.p & a.p = a.p)"""


def _closed_of_few_types(rows: str, total: str, xi: float) -> str:
    """Closed patterns as the intersections of transactions, where there are few different ones."""
    shown = "array_to_string(list_filter(range(1, 63), lambda i: p & (CAST(1 AS BIGINT) << (i - 1)) <> 0), ' ')"
    return f"""WITH RECURSIVE long AS MATERIALIZED ({rows}), total AS MATERIALIZED (SELECT ({total}) AS total),
counts AS MATERIALIZED (SELECT item, count(*) AS n FROM long GROUP BY item HAVING count(*) > (SELECT {xi} * total FROM total)),
types AS MATERIALIZED (SELECT mask, count(*) AS w FROM (SELECT tid, bit_or(CAST(1 AS BIGINT) << (i - 1)) AS mask FROM long JOIN (SELECT item, row_number() OVER (ORDER BY n DESC, item) AS i FROM counts) USING (item) GROUP BY tid) GROUP BY mask),
met(p) AS (SELECT mask FROM types UNION SELECT p & mask FROM met, types),
freq AS (SELECT p, CAST(sum(w) AS BIGINT) AS n FROM met JOIN types ON mask & p = p WHERE p <> 0 GROUP BY p)
SELECT {shown} AS items, CAST(bit_count(p) AS INT) AS len, n, round(n / total, 8) AS sup FROM freq, total WHERE n > {xi} * total"""


_BRAND = _workload("brand")
_BRAND_MODEL = _BRAND + """,
pats AS MATERIALIZED (SELECT p, n, len, n / CAST(total AS DOUBLE) AS sup, array_to_string(own, ' ') AS items, list_min(own) AS gid FROM
  (SELECT a.*, list_filter(range(1, 64), lambda i: (a.p >> CAST(i - 1 AS HUGEINT)) & CAST(1 AS HUGEINT) <> 0) AS own FROM freq a
   WHERE NOT EXISTS (SELECT 1 FROM freq b WHERE b.n = a.n AND b.len = a.len + 1 AND b.p & a.p = a.p)), total),
ids AS MATERIALIZED (SELECT i, b FROM bits),
""" + _MODEL
_BRAND_SHOWN = "array_to_string(list_filter(range(1, 64), lambda i: (p >> CAST(i - 1 AS HUGEINT)) & CAST(1 AS HUGEINT) <> 0), ' ') AS items, CAST(len AS INT) AS len, n, round(n / total, 8) AS sup"

_ENTITIES = """WITH cust AS (
  SELECT ['nation=' || c_nationkey, 'region=' || n_regionkey, 'segment=' || c_mktsegment, CASE WHEN c_acctbal < 0 THEN 'balance=neg' ELSE 'balance=pos' END] AS t
  FROM customer JOIN nation ON c_nationkey = n_nationkey),
total AS MATERIALIZED (SELECT count(*) AS total FROM cust),
dict AS MATERIALIZED (SELECT row_number() OVER (ORDER BY n DESC, item) AS item_id, item, n FROM (SELECT item, count(*) AS n FROM (SELECT unnest(t) AS item FROM cust) GROUP BY item), total WHERE n > 0.01 * total),
coded AS (SELECT k, bit_or(CAST(1 AS BIGINT) << (item_id - 1)) AS mask FROM (SELECT row_number() OVER () AS k, t FROM cust) c, UNNEST(t) u(item) JOIN dict USING (item) GROUP BY k),
types AS MATERIALIZED (SELECT mask, count(*) AS w FROM coded GROUP BY mask),
bits AS (SELECT mask, w, list_filter(range(0, 62), lambda i: mask & (CAST(1 AS BIGINT) << i) <> 0) AS bs FROM types),
parts AS (SELECT w, list_sum(list_transform(range(0, len(bs)), lambda k: CASE WHEN s & (1 << k) <> 0 THEN CAST(1 AS BIGINT) << bs[k + 1] ELSE 0 END)) AS p FROM bits, range(1, 16) r(s) WHERE s < (1 << len(bs))),
freq AS MATERIALIZED (SELECT CAST(p AS BIGINT) AS p, CAST(bit_count(CAST(p AS BIGINT)) AS INT) AS len, CAST(sum(w) AS BIGINT) AS n, round(sum(w) / any_value(total), 8) AS sup FROM parts, total GROUP BY p HAVING sum(w) > 0.01 * any_value(total))"""
_CLOSED = "NOT EXISTS (SELECT 1 FROM freq b WHERE b.p & a.p = a.p AND b.p <> a.p AND b.n = a.n)"
_MAXIMAL = "NOT EXISTS (SELECT 1 FROM freq b WHERE b.p & a.p = a.p AND b.p <> a.p)"


def _kl(first: str, second: str) -> str:
    return " + ".join(f"CASE WHEN {first}{c} > 0 THEN {first}{c} * ln({first}{c} / {second}{c}) ELSE 0 END" for c in ("11", "10", "01", "00"))


def _distance(where: str, value: str | None = None, lam: float = LAMBDA) -> str:
    """Distances of all profile pairs over the terms that ``where`` keeps (x, y: bits; p, q: master patterns)."""
    single = lambda g, i: f"coalesce((SELECT t.p FROM theta t WHERE t.gid = {g} AND t.i = {i} AND t.j = {i}), 0)"
    pair = lambda g: f"coalesce((SELECT t.p FROM theta t WHERE t.gid = {g} AND t.i = a AND t.j = b), 0)"
    back = lambda i, j: f"coalesce((SELECT u FROM bg WHERE bg.i = {i} AND bg.j = {j}), 0)"
    value = value or f"CASE WHEN a < b THEN {_kl('p', 'q')} ELSE CASE WHEN p1 > 0 THEN p1 * ln(p1 / q1) ELSE 0 END + CASE WHEN 1 - p1 > 0 THEN (1 - p1) * ln((1 - p1) / (1 - q1)) ELSE 0 END END"
    cells = ", ".join(
        f"{lam} * ({u}) + {1 - lam} * ({v}) AS {t}{c}"
        for t in ("p", "q")
        for c, u, v in (("11", "uab", f"{t}ab"), ("10", "ua - uab", f"{t}a - {t}ab"), ("01", "ub - uab", f"{t}b - {t}ab"), ("00", "1 - ua - ub + uab", f"1 - {t}a - {t}b + {t}ab"), ("1", "ua", f"{t}a"))
    )
    return _TYPE + f""",
two AS (SELECT p.gid AS gp, q.gid AS gq, p.chi AS p, q.chi AS q, abs(p.rho - q.rho) / greatest(p.rho, q.rho) AS gap FROM heads p JOIN heads q ON p.gid < q.gid),
asked AS (SELECT gp, gq, x.i AS a, y.i AS b FROM two, ids x, ids y WHERE x.i <= y.i AND ({where})),
looked AS MATERIALIZED (SELECT gp, gq, a, b, {single('gp', 'a')} AS pa, {single('gp', 'b')} AS pb, {pair('gp')} AS pab, {single('gq', 'a')} AS qa, {single('gq', 'b')} AS qb, {pair('gq')} AS qab,
  {back('a', 'a')} AS ua, {back('b', 'b')} AS ub, {back('a', 'b')} AS uab FROM asked),
smooth AS MATERIALIZED (SELECT gp, gq, a, b, {cells} FROM looked)
SELECT CAST(gp AS INT) AS gp, CAST(gq AS INT) AS gq, round(coalesce(any_value(kl), 0), 7) AS kl, round(any_value(gap), 8) AS gap FROM two
LEFT JOIN (SELECT gp, gq, sum({value}) AS kl FROM smooth GROUP BY gp, gq) USING (gp, gq) GROUP BY gp, gq"""


_INSIDE = "(x.i < y.i AND ((p & x.b <> 0 AND p & y.b <> 0) OR (q & x.b <> 0 AND q & y.b <> 0)))"
_COMBO3 = f"{_INSIDE} OR (x.i = y.i AND bit_count(p) = 1 AND p & x.b <> 0)"
# A master pattern of one item on both sides counts its item twice, once for each.
_UNION = "(p | q) & x.b <> 0 AND (p | q) & y.b <> 0"
_COMBO2 = f"CASE WHEN bit_count(p & q) > 1 THEN (x.i < y.i AND p & q & x.b <> 0 AND p & q & y.b <> 0) OR (x.i = y.i AND (p | q) & x.b <> 0 AND (p & q & x.b) = 0) ELSE x.i = y.i AND {_UNION} END"
_JS = (
    "CASE WHEN a < b THEN ("
    + " + ".join(f"p{c} * ln(p{c} / ((p{c} + q{c}) / 2)) + q{c} * ln(q{c} / ((p{c} + q{c}) / 2))" for c in ("11", "10", "01", "00"))
    + ") / 2 ELSE (p1 * ln(p1 / ((p1 + q1) / 2)) + (1 - p1) * ln((1 - p1) / (1 - (p1 + q1) / 2)) + q1 * ln(q1 / ((p1 + q1) / 2)) + (1 - q1) * ln((1 - q1) / (1 - (p1 + q1) / 2))) / 2 END"
)


def _both_lone(sql: str) -> str:
    """Combination 3 lists the item of a one-item master pattern for either side."""
    one = "SELECT gp, gq, x.i, x.i FROM two, ids x WHERE bit_count(q) = 1 AND q & x.b <> 0"
    return sql.replace("\nlooked AS", f"\nasked3 AS (SELECT gp, gq, a, b FROM asked UNION ALL {one}),\nlooked AS").replace("AS uab FROM asked)", "AS uab FROM asked3)")


_MI = " + ".join(f"CASE WHEN {c} > 0 THEN {c} * ln({c} / ({m})) ELSE 0 END" for c, m in (("p11", "pi * pj"), ("p10", "pi * (1 - pj)"), ("p01", "(1 - pi) * pj"), ("p00", "(1 - pi) * (1 - pj)")))
_SUPPORT_STEPS = _TYPE + """,
steps2 AS (SELECT c.gid, c.p, rho, ids.i, t.p AS pi, lag(ids.i) OVER w AS before, lag(t.p) OVER w AS p_before FROM covers c JOIN ids ON c.p & b <> 0
  JOIN theta t ON t.gid = c.gid AND t.i = ids.i AND t.j = ids.i WINDOW w AS (PARTITION BY c.gid, c.p ORDER BY t.p DESC, ids.i)),
chain2 AS (SELECT s.gid, s.p, any_value(rho) * product(CASE WHEN before IS NULL THEN pi ELSE t.p / p_before END) AS s FROM steps2 s
  LEFT JOIN theta t ON t.gid = s.gid AND t.i = least(before, s.i) AND t.j = greatest(before, s.i) GROUP BY s.gid, s.p)
SELECT items, CAST(gid AS INT) AS gid, round(s, 8) AS s_hat FROM chain2 JOIN (SELECT p, items FROM pats) USING (p)"""
_SHOWN = "SELECT items, CAST(len AS INT) AS len, CAST(n AS BIGINT) AS n, round(sup, 8) AS sup FROM pats"
_PICK = _TYPE + " SELECT items, round({value}, 8) AS s_hat FROM chain JOIN covers USING (gid, p) GROUP BY items"


def _tree_gain() -> str:
    """Largest sum over all spanning trees, by growing edge sets of at most five edges."""
    return _TYPE + f""",
mi AS (SELECT gid, i, j, {_MI} AS mi, row_number() OVER (PARTITION BY gid ORDER BY i, j) AS e FROM joint),
grown(gid, last, used, total, parts) AS (
  SELECT gid, CAST(0 AS BIGINT), 0, CAST(0 AS DOUBLE), list_transform(range(0, 7), lambda k: k) FROM heads
  UNION ALL
  SELECT g.gid, m.e, used + 1, total + m.mi, list_transform(parts, lambda x: CASE WHEN x = parts[m.j + 1] THEN parts[m.i + 1] ELSE x END)
  FROM grown g JOIN mi m ON m.gid = g.gid AND m.e > g.last AND parts[m.i + 1] <> parts[m.j + 1])
SELECT CAST(g.gid AS INT) AS gid, round(max(total), 8) AS kruskal, any_value(bit_count(chi) - 1) AS kruskal_edges, round(max(total), 8) AS prim, any_value(bit_count(chi) - 1) AS prim_edges
FROM grown g JOIN heads h ON h.gid = g.gid WHERE used = bit_count(chi) - 1 GROUP BY g.gid"""


def _forest(node: str, edges: str) -> str:
    """grown: acyclic edge sets of each ``node``'s graph (edges: node, e, i, j, w), with their sums and edges."""
    keys = ", ".join(f"g.{c}" for c in node.split(", "))
    return f"""
grown({node}, last, used, total, parts, es) AS (
  SELECT {node}, CAST(0 AS BIGINT), 0, CAST(0 AS DOUBLE), list_transform(range(0, 7), lambda k: k), CAST([] AS STRUCT(i INT, j INT)[]) FROM (SELECT DISTINCT {node} FROM nodes)
  UNION ALL
  SELECT {keys}, m.e, used + 1, total + m.w, list_transform(parts, lambda x: CASE WHEN x = parts[m.j + 1] THEN parts[m.i + 1] ELSE x END), list_append(es, {{'i': m.i, 'j': m.j}})
  FROM grown g JOIN {edges} m ON {" AND ".join(f"m.{c} = g.{c}" for c in node.split(", "))} AND m.e > g.last AND parts[m.i + 1] <> parts[m.j + 1])"""


def _smooth_mi() -> str:
    """smi: mutual information of each profile's pairs after smoothing."""
    s = lambda p, u: f"({LAMBDA} * ({u}) + {1 - LAMBDA} * ({p}))"
    i, j = "coalesce(a.u, 0)", "coalesce(b.u, 0)"
    ij = "coalesce(ab.u, 0)"
    cells = ((s("p11", ij), f"{s('pi', i)} * {s('pj', j)}"), (s("p10", f"{i} - {ij}"), f"{s('pi', i)} * (1 - {s('pj', j)})"), (s("p01", f"{j} - {ij}"), f"(1 - {s('pi', i)}) * {s('pj', j)}"), (s("p00", f"1 - {i} - {j} + {ij}"), f"(1 - {s('pi', i)}) * (1 - {s('pj', j)})"))
    value = " + ".join(f"CASE WHEN {c} > 0 THEN {c} * ln({c} / ({m})) ELSE 0 END" for c, m in cells)
    return f"""
smi AS MATERIALIZED (SELECT t.gid, t.i, t.j, round({value}, 12) AS w FROM joint t LEFT JOIN bg a ON a.i = t.i AND a.j = t.i LEFT JOIN bg b ON b.i = t.j AND b.j = t.j LEFT JOIN bg ab ON ab.i = t.i AND ab.j = t.j)"""


def _tree_estimate() -> str:
    """Estimates by the whole tree: its joint distribution is summed over all states that hold the pattern."""
    return _TYPE + f""",{_smooth_mi()},
nodes AS (SELECT gid, chi FROM heads),
es AS (SELECT gid, i, j, w, row_number() OVER (PARTITION BY gid ORDER BY i, j) AS e FROM smi),{_forest("gid", "es")},
best AS MATERIALIZED (SELECT gid, arg_max(es, total) AS es FROM grown JOIN heads USING (gid) WHERE used = bit_count(chi) - 1 GROUP BY gid),
edge AS (SELECT gid, e.i AS i, e.j AS j FROM (SELECT gid, unnest(es) AS e FROM best)),
degree AS MATERIALIZED (SELECT h.gid, ids.i, any_value(t.p) AS p, count(e.i) AS d FROM heads h JOIN ids ON chi & b <> 0 JOIN theta t ON t.gid = h.gid AND t.i = ids.i AND t.j = ids.i
  LEFT JOIN edge e ON e.gid = h.gid AND (e.i = ids.i OR e.j = ids.i) GROUP BY h.gid, ids.i),
states AS (SELECT gid, chi, s FROM heads, range(0, 64) r(s) WHERE s & ~chi = 0),
node_part AS (SELECT gid, s, list_product(list(CASE WHEN d > 1 THEN pow(CASE WHEN s & (1 << (i - 1)) <> 0 THEN p ELSE 1 - p END, d - 1) WHEN d = 0 THEN 1 / CASE WHEN s & (1 << (i - 1)) <> 0 THEN p ELSE 1 - p END ELSE 1 END)) AS below FROM states JOIN degree USING (gid) GROUP BY gid, s),
edge_part AS (SELECT x.gid, s, product(CASE WHEN s & (1 << (x.i - 1)) <> 0 THEN CASE WHEN s & (1 << (x.j - 1)) <> 0 THEN p11 ELSE p10 END ELSE CASE WHEN s & (1 << (x.j - 1)) <> 0 THEN p01 ELSE p00 END END) AS above
  FROM states JOIN edge x USING (gid) JOIN joint t ON t.gid = x.gid AND t.i = x.i AND t.j = x.j GROUP BY x.gid, s),
mass AS MATERIALIZED (SELECT n.gid, n.s, CASE WHEN coalesce(above, 1) = 0 THEN 0 ELSE coalesce(above, 1) / below END AS m FROM node_part n LEFT JOIN edge_part e ON e.gid = n.gid AND e.s = n.s)
SELECT items, CAST(c.gid AS INT) AS gid, round(any_value(rho) * sum(m), 8) AS s_hat FROM covers c JOIN mass ON mass.gid = c.gid AND mass.s & c.p = c.p GROUP BY items, c.gid"""


def _local_tree_estimate() -> str:
    """Estimates by the tree over the pattern's own items: its edges' pairs over its inner nodes' singles."""
    return _TYPE + f""",{_smooth_mi()},
nodes AS (SELECT gid, p FROM covers),
es AS (SELECT c.gid, c.p, i, j, w, row_number() OVER (PARTITION BY c.gid, c.p ORDER BY i, j) AS e FROM covers c JOIN smi ON smi.gid = c.gid WHERE c.p & (1 << (i - 1)) <> 0 AND c.p & (1 << (j - 1)) <> 0),{_forest("gid, p", "es")},
best AS MATERIALIZED (SELECT gid, p, arg_max(es, total) AS es FROM grown WHERE used = bit_count(p) - 1 GROUP BY gid, p),
edge AS (SELECT gid, p, e.i AS i, e.j AS j FROM (SELECT gid, p, unnest(es) AS e FROM best)),
above AS (SELECT x.gid, x.p, product(p11) AS v FROM edge x JOIN joint t ON t.gid = x.gid AND t.i = x.i AND t.j = x.j GROUP BY x.gid, x.p),
degree AS (SELECT c.gid, c.p, ids.i, any_value(t.p) AS q, count(x.i) AS d FROM covers c JOIN ids ON c.p & b <> 0 JOIN theta t ON t.gid = c.gid AND t.i = ids.i AND t.j = ids.i
  LEFT JOIN edge x ON x.gid = c.gid AND x.p = c.p AND (x.i = ids.i OR x.j = ids.i) GROUP BY c.gid, c.p, ids.i),
below AS (SELECT gid, p, product(CASE WHEN d = 0 THEN 1 / q ELSE pow(q, d - 1) END) AS v FROM degree GROUP BY gid, p)
SELECT items, CAST(c.gid AS INT) AS gid, round(rho * CASE WHEN coalesce(a.v, 1) = 0 THEN 0 ELSE coalesce(a.v, 1) / b.v END, 8) AS s_hat FROM covers c JOIN below b ON b.gid = c.gid AND b.p = c.p LEFT JOIN above a ON a.gid = c.gid AND a.p = c.p"""


def _greedy(k: int) -> str:
    """Greedy covering: the state is the list of patterns that are left; every step takes the best candidate."""
    return _ENTITIES.replace("WITH cust", "WITH RECURSIVE cust", 1) + f""",
listed AS MATERIALIZED (SELECT p, list_filter(range(1, 62), lambda i: p & (CAST(1 AS BIGINT) << (i - 1)) <> 0) AS l FROM freq),
tops AS MATERIALIZED (SELECT list([p] ORDER BY l) AS ts FROM listed a WHERE NOT EXISTS (SELECT 1 FROM freq b WHERE b.p & a.p = a.p AND b.p <> a.p)),
flat AS MATERIALIZED (SELECT list_transform(ts, lambda x: x[1]) AS ts FROM tops),
steps(rank, left_over, best, gain) AS (
  SELECT 0, (SELECT list(p) FROM freq), CAST(0 AS BIGINT), CAST(0 AS BIGINT)
  UNION ALL
  SELECT rank + 1, list_filter(left_over, lambda x: x & ts[pos] <> x), ts[pos], gains[pos] FROM
    (SELECT rank, left_over, ts, gains, list_position(gains, list_max(gains)) AS pos FROM
      (SELECT rank, left_over, ts, list_transform(ts, lambda t: len(list_filter(left_over, lambda x: x & t = x))) AS gains FROM steps, flat WHERE rank < {k}))
  WHERE gains[pos] > 0)
SELECT rank, {_items('best', 62)} AS items, CAST(gain AS INT) AS gain, round(1 - len(left_over) / (SELECT count(*) FROM freq), 8) AS covered FROM steps WHERE rank > 0"""


def oracle_sql() -> dict[str, str]:
    brand0 = "WITH " + _TX.format(column="p_brand", xi=0)
    ent = lambda where: _ENTITIES + f" SELECT {_items('p', 62)} AS items, len, n, sup FROM freq a WHERE {where}"
    halves = ", moved AS (SELECT *, CASE WHEN gid <= 3 THEN 1 ELSE 4 END AS new FROM heads)"
    reverse = _both_lone(_distance(_COMBO3, f"CASE WHEN a < b THEN {_kl('q', 'p')} ELSE CASE WHEN q1 > 0 THEN q1 * ln(q1 / p1) ELSE 0 END + CASE WHEN 1 - q1 > 0 THEN (1 - q1) * ln((1 - q1) / (1 - p1)) ELSE 0 END END"))
    present = _both_lone(_distance(_COMBO3, "CASE WHEN a < b THEN p11 * ln(p11 / q11) ELSE p1 * ln(p1 / q1) END"))
    return {
        "tx_type": _TYPE + f" SELECT {_items('mask', 7)} AS items, w FROM types",
        "tx_brand": brand0 + f" SELECT {_items('mask')} AS items, w FROM types",
        "tx_compact": "WITH " + _TX.format(column="p_brand", xi=0.16) + f" SELECT {_items('mask')} AS items, w FROM types",
        "item_dictionary": brand0 + " SELECT item_id, item, n, round(n / total, 8) AS u FROM dict, total",
        "pattern_support": _TYPE + f", asked(m) AS (VALUES (3), (4), (41), (63), (64)) SELECT {_items('m', 8)} AS items, CAST(bit_count(m) AS INT) AS len, CAST(coalesce(sum(w), 0) AS BIGINT) AS n, round(coalesce(sum(w), 0) / (SELECT total FROM total), 8) AS sup FROM asked LEFT JOIN types ON mask & m = m GROUP BY m",
        "frequent_type": _TYPE + f" SELECT {_items('p', 7)} AS items, CAST(bit_count(p) AS INT) AS len, CAST(n AS BIGINT) AS n, round(n / total, 8) AS sup FROM freq, total",
        "frequent_brand": _BRAND + f" SELECT {_BRAND_SHOWN} FROM freq, total",
        "topk_brand": _BRAND + f" SELECT {_BRAND_SHOWN} FROM freq, total WHERE len >= 2 ORDER BY n DESC, len, list_filter(range(1, 64), lambda i: (p >> CAST(i - 1 AS HUGEINT)) & CAST(1 AS HUGEINT) <> 0) LIMIT 50",
        "tx_attrs": f"SELECT array_to_string(t, ' ') AS tokens, count(*) AS w FROM ({_ATTRS}) GROUP BY 1",
        "items_attrs": f"SELECT CAST(row_number() OVER (ORDER BY count(*) DESC, item) AS INT) AS item_id, item, count(*) AS n, round(count(*) / (SELECT count(*) FROM ({_ATTRS})), 8) AS u FROM (SELECT unnest(t) AS item FROM ({_ATTRS})) GROUP BY item",
        **{f"closed_{name}": _closed_of(name) for name in _WORKLOADS},
        "closed_tags": _closed_of_few_types("SELECT DISTINCT page_id AS tid, lower(unnest(regexp_extract_all(html, '<([A-Za-z][A-Za-z0-9]*)', 1))) AS item FROM pages", "SELECT count(DISTINCT page_id) FROM pages", 0.5),
        "compared_entities": _ENTITIES + f", kinds AS (SELECT p, {_CLOSED} AS c, {_MAXIMAL} AS m FROM freq a) SELECT {_items('p', 62)} AS items, CASE WHEN c AND m THEN 'both' WHEN c THEN 'first' ELSE 'second' END AS kind FROM kinds WHERE c OR m",
        "profile_theta_brand": _BRAND_MODEL + " SELECT CAST(gid AS INT) AS gid, i, j, CAST(n AS BIGINT) AS n, round(p, 8) AS p FROM theta",
        "est_indep_brand": _BRAND_MODEL + " SELECT items, CAST(i.gid AS INT) AS gid, round(s, 8) AS s_hat FROM indep i JOIN (SELECT p, items FROM pats) USING (p)",
        "est_chain_brand": _BRAND_MODEL + " SELECT items, CAST(c.gid AS INT) AS gid, round(s, 8) AS s_hat FROM chain c JOIN (SELECT p, items FROM pats) USING (p)",
        "est_tree": _tree_estimate(),
        "est_tree_sequential": _tree_estimate(),
        "est_tree_local": _local_tree_estimate(),
        "covering_sets": _greedy(20),
        "frequent_entities": ent("true"),
        "closed_entities": ent(_CLOSED),
        "maximal_entities": ent(_MAXIMAL),
        "expand_closed_entities": ent("true"),
        "condensation": _ENTITIES + f" SELECT count(*) AS frequent, count(*) FILTER ({_CLOSED}) AS closed, count(*) FILTER ({_MAXIMAL}) AS maximal, round(count(*) FILTER ({_CLOSED}) / count(*), 8) AS closed_ratio, round(count(*) FILTER ({_MAXIMAL}) / count(*), 8) AS maximal_ratio FROM freq a",
        "covering_sets_score": _ENTITIES + f", chosen AS (SELECT p FROM (SELECT p, len, n, list_filter(range(1, 62), lambda i: p & (CAST(1 AS BIGINT) << (i - 1)) <> 0) AS l FROM freq a WHERE {_MAXIMAL}) ORDER BY n DESC, len, l LIMIT 3) SELECT count(*) AS patterns, count(*) FILTER (EXISTS (SELECT 1 FROM chosen c WHERE c.p & a.p = a.p)) AS covered FROM freq a",
        "rules_type": _TYPE + f" SELECT {_items('b.p', 7)} AS body, i AS head, CAST(f.n AS BIGINT) AS n, round(f.n / b.n, 8) AS confidence, round(f.n * (SELECT CAST(total AS DOUBLE) FROM total) / (b.n * h.n), 8) AS lift FROM freq f JOIN ids ON f.p & ids.b <> 0 JOIN freq b ON b.p = f.p - ids.b JOIN freq h ON h.p = ids.b WHERE f.n / b.n >= 0.3",
        "cover_type": _TYPE + " SELECT items, count(*) AS types, CAST(sum(w) AS BIGINT) AS n FROM pats JOIN types ON mask & p = p GROUP BY items",
        "union_exact": _TYPE + " SELECT CAST(gid AS INT) AS gid, CAST(sum(w) AS BIGINT) AS n FROM held GROUP BY gid",
        # Sketches of fewer types than they hold are exact.
        "union_sketch": _TYPE + " SELECT CAST(gid AS INT) AS gid, CAST(sum(w) AS BIGINT) AS n FROM held GROUP BY gid",
        "union_bitmap": _TYPE + " SELECT CAST(gid AS INT) AS gid, CAST(sum(w) AS BIGINT) AS n FROM held GROUP BY gid",
        "subsets_udtf": _TYPE + f" SELECT items, {_items('q.p', 7)} AS subset FROM pats JOIN masks q ON pats.p & q.p = q.p AND bit_count(q.p) <= 2",
        "profile_head": _TYPE + f" SELECT CAST(gid AS INT) AS gid, {_items('chi', 7)} AS chi, CAST(n AS BIGINT) AS n, round(rho, 8) AS rho, members FROM heads",
        "profile_theta": _TYPE + " SELECT CAST(gid AS INT) AS gid, i, j, CAST(n AS BIGINT) AS n, round(p, 8) AS p FROM theta",
        "profile_joint": _TYPE + " SELECT CAST(gid AS INT) AS gid, i, j, round(p11, 8) AS p11, round(p10, 8) AS p10, round(p01, 8) AS p01, round(p00, 8) AS p00 FROM joint",
        "smooth_theta": _TYPE + f" SELECT CAST(gid AS INT) AS gid, i, j, round({LAMBDA} * u + {1 - LAMBDA} * p, 8) AS p FROM theta JOIN bg USING (i, j)",
        "merge_approx": _TYPE + halves + " SELECT new AS gid, i, j, round(sum(p * rho) / any_value(r), 8) AS p FROM theta JOIN moved USING (gid) JOIN (SELECT new, sum(rho) AS r FROM moved GROUP BY new) USING (new) GROUP BY new, i, j",
        "merge_udaf": _TYPE + halves + " SELECT new AS gid, i, j, round(sum(p * rho) / any_value(r), 8) AS p FROM theta JOIN moved USING (gid) JOIN (SELECT new, sum(rho) AS r FROM moved GROUP BY new) USING (new) GROUP BY new, i, j",
        "merge_exact": _TYPE + halves + """, held2 AS (SELECT DISTINCT new, mask, w FROM held JOIN moved USING (gid)), head2 AS (SELECT new, bit_or(chi) AS chi FROM moved GROUP BY new)
SELECT h.new AS gid, x.i, y.i AS j, round(coalesce(sum(w) FILTER (mask & x.b <> 0 AND mask & y.b <> 0), 0) / sum(w), 8) AS p
FROM head2 h JOIN ids x ON chi & x.b <> 0 JOIN ids y ON chi & y.b <> 0 AND y.i >= x.i JOIN held2 USING (new) GROUP BY h.new, x.i, y.i""",
        "mutual_info": _TYPE + f" SELECT CAST(gid AS INT) AS gid, i, j, round({_MI}, 8) AS mi FROM joint",
        "dep_tree_gain": _tree_gain(),
        "est_indep": _TYPE + " SELECT items, CAST(i.gid AS INT) AS gid, round(s, 8) AS s_hat FROM indep i JOIN (SELECT p, items FROM pats) USING (p)",
        "est_chain": _TYPE + " SELECT items, CAST(c.gid AS INT) AS gid, round(s, 8) AS s_hat FROM chain c JOIN (SELECT p, items FROM pats) USING (p)",
        "est_chain_support_order": _SUPPORT_STEPS,
        "pick_max": _PICK.format(value="max(s)"),
        "pick_similar": _PICK.format(value="arg_min(s, CAST(d AS INT) * 100 + gid)"),
        "pick_own": _PICK.format(value="max(s) FILTER (gid = own)"),
        "kl_combo1": _distance(f"x.i < y.i AND {_UNION}"),
        "kl_combo2": _distance(_COMBO2),
        "kl_combo3": _both_lone(_distance(_COMBO3)),
        "kl_combo3_reverse": reverse,
        "kl_single": _distance(f"x.i = y.i AND {_UNION}"),
        "js_combo3": _both_lone(_distance(_COMBO3, _JS)),
        "kl_present_only": present,
        "support_gap": "SELECT gp, gq, gap FROM (" + _distance(f"x.i = y.i AND {_UNION}") + ")",
        "overlap_jaccard": _TYPE + """, cov AS (SELECT items, mask, w FROM pats JOIN types ON mask & p = p), n AS (SELECT items, sum(w) AS n FROM cov GROUP BY items)
SELECT a.items AS p, b.items AS q, round(sum(a.w) / (any_value(x.n) + any_value(y.n) - sum(a.w)), 8) AS jaccard FROM cov a JOIN cov b ON a.mask = b.mask AND a.items < b.items JOIN n x ON x.items = a.items JOIN n y ON y.items = b.items GROUP BY a.items, b.items""",
        "restoration_error": _ERRORS + " SELECT method, count(*) AS patterns, round(avg(e), 8) AS j FROM errors GROUP BY method",
        "error_quantiles": _ERRORS + " SELECT method, round(quantile_cont(e, 0.5), 8) AS p50, round(quantile_cont(e, 0.95), 8) AS p95, round(max(e), 8) AS worst, round(avg(signed), 8) AS bias FROM errors GROUP BY method",
        "error_ratio": _ERRORS + ", j AS (SELECT avg(e) FILTER (method = 'chain') AS c, avg(e) FILTER (method = 'indep') AS i FROM errors) SELECT round(c, 8) AS chain, round(i, 8) AS indep, round(c / i, 6) AS ratio FROM j",
        "rollup_error": _ERRORS + " SELECT method, CAST(len AS INT) AS len, count(*) AS patterns, round(avg(e), 8) AS j FROM errors GROUP BY ROLLUP (method, len)",
        "cube_error": _ERRORS + " SELECT method, CAST(len AS INT) AS len, count(*) AS patterns, round(avg(e), 8) AS j FROM errors GROUP BY CUBE (method, len)",
        "compression": _TYPE + " SELECT count(*) AS profiles, (SELECT count(*) FROM pats) AS patterns, round((SELECT count(*) FROM pats) / count(*), 8) AS ratio, CAST(sum(bit_count(chi)) AS BIGINT) AS singles, CAST(sum(bit_count(chi) * (bit_count(chi) + 1) // 2) AS BIGINT) AS parameters FROM heads",
        "session_baskets": """WITH e AS (SELECT user_id, ts, event_type, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WHERE ts IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e),
b AS (SELECT user_id, k, string_agg(DISTINCT event_type, ' ' ORDER BY event_type) AS items, count(*) AS n FROM s GROUP BY user_id, k)
SELECT items, count(*) AS sessions, CAST(sum(n) AS BIGINT) AS events FROM b GROUP BY items""",
    }
