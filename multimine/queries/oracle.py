"""The same questions in plain SQL: unrolled self-joins over the raw tables."""

from __future__ import annotations

from decimal import Decimal

from ..plans.frontend import MiningQuery
from ..plans.grid import Conjunct
from ..plans.predicate import And, Compare, Not, Or, Predicate, clauses_of
from ..sources.datasets import DENSE_ATTRIBUTES, LANGUAGES, REGIONS

_CASE_REGION = "CASE r_name " + " ".join(f"WHEN '{k}' THEN '{v}'" for k, v in REGIONS.items()) + " END"
_REGION_JOIN = "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_REGION = f"SELECT DISTINCT {_CASE_REGION} AS dataset, l_orderkey AS tid, unnest([p_brand, p_type, p_name]) AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN ({_REGION_JOIN}) ON l_orderkey = o_orderkey"


def _moved(group: int) -> str:
    return f"'b' || CASE WHEN b % 5 = {group} AND coin < 50 THEN (b + 7) % 25 + 1 ELSE b END"


_PERTURBED_LINES = "SELECT l_orderkey AS tid, regexp_extract(p_brand, '([0-9]+)', 1)::INT AS b, (l_orderkey * 31 + l_partkey * 17 + l_linenumber) % 100 AS coin, p_type, p_name FROM lineitem JOIN part ON l_partkey = p_partkey"
_PERTURBED = f"SELECT DISTINCT dataset, tid, unnest([brand, p_type, p_name]) AS item FROM (" + " UNION ALL ".join(
    f"SELECT '{d}' AS dataset, tid, {brand} AS brand, p_type, p_name FROM ({_PERTURBED_LINES}) WHERE tid % 2 = {side}" for d, side, brand in (("A", 0, "'b' || b"), ("B", 0, _moved(1)), ("C", 1, _moved(2)), ("D", 1, _moved(3)))) + ")"
_DENSE_ROWS = f"""SELECT {_CASE_REGION} AS dataset, l_orderkey AS tid, * FROM (SELECT l_orderkey, year(max(l_shipdate)) AS ship_year, max(l_extendedprice) AS max_price, max(l_quantity) AS max_quantity, min(l_quantity) AS min_quantity,
 count(*) AS n_lines, max(round(l_discount * 100)::INT) AS max_discount, min(round(l_tax * 100)::INT) AS min_tax, count(DISTINCT p_type) AS n_types, max(p_size) AS max_size, max(l_linestatus = 'O') AS has_o, max(l_returnflag = 'R') AS has_r
 FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey) JOIN ({_REGION_JOIN}) ON l_orderkey = o_orderkey"""
_DENSE = f"SELECT dataset, tid, unnest([{', '.join(f"'{n}=' || ({t})::VARCHAR" for n, t in DENSE_ATTRIBUTES.items())}]) AS item FROM ({_DENSE_ROWS})"
_CASE_LANG = "CASE lang " + " ".join(f"WHEN '{k}' THEN '{v}'" for k, v in LANGUAGES.items()) + " END"
_DOCS = f"""SELECT w.* FROM (SELECT DISTINCT {_CASE_LANG} AS dataset, doc_id AS tid, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS item FROM documents) w JOIN (
 SELECT DISTINCT item FROM (SELECT dataset, item, count(*) AS c FROM (SELECT DISTINCT {_CASE_LANG} AS dataset, doc_id AS tid, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS item FROM documents) GROUP BY ALL)
 JOIN (SELECT {_CASE_LANG} AS dataset, count(*) AS n FROM documents WHERE regexp_matches(lower(text), '[a-zà-ÿ]') GROUP BY ALL) USING (dataset) WHERE c * 100 >= 30 * n) USING (item)"""
_SIGNS = "SELECT chr((65 + label % 4)::INT) AS dataset, vec_id AS tid, 'd' || (i - 1) || CASE WHEN embedding[i] > 0 THEN '+' ELSE '-' END AS item FROM (SELECT *, unnest(range(1, 65)) AS i FROM embeddings)"
_EVENTS = "SELECT DISTINCT chr((65 + user_id % 4)::INT) AS dataset, user_id * 100000 + date_diff('day', DATE '1970-01-01', ts::DATE) AS tid, event_type AS item FROM events"
_SEVENTHS = "SELECT DISTINCT substr('ABCDXYZ', (user_id % 7 + 1)::INT, 1) AS dataset, user_id * 100000 + date_diff('day', DATE '1970-01-01', ts::DATE) AS tid, event_type AS item FROM events"
_SEVENTHS = "SELECT DISTINCT substr('ABCDXYZ', (user_id % 7 + 1)::INT, 1) AS dataset, user_id * 100000 + date_diff('day', DATE '1970-01-01', ts::DATE) AS tid, event_type AS item FROM events"

GROUP_SQL = {"basket_region": _REGION, "brand_only": f"SELECT * FROM ({_REGION}) WHERE item LIKE 'Brand#%'", "basket_perturbed": _PERTURBED, "orders_dense": _DENSE, "docs_lang": _DOCS, "embed_sign": _SIGNS, "events_daily": _EVENTS, "events_sevenths": _SEVENTHS}


def _e6(t: Decimal) -> int:
    return int(t * 1_000_000)


def compare_sql(d: str, op: str, t: Decimal) -> str:
    return f"coalesce(c_{d}, 0) * 1000000 {op} {_e6(t)} * n_{d}"


def condition_sql(p: Predicate) -> str:
    match p:
        case Compare(d, op, t):
            return compare_sql(d, op, t)
        case Not(part):
            return f"NOT ({condition_sql(part)})"
        case And(parts):
            return "(" + " AND ".join(map(condition_sql, parts)) + ")"
        case Or(parts):
            return "(" + " OR ".join(map(condition_sql, parts)) + ")"
    raise TypeError(p)


def column_sql(c: Conjunct) -> str:
    return "(" + " AND ".join(compare_sql(d, ">=", t) for d, t in c.cells) + ")"


def counts_sql(group: str, datasets, max_len: int | None = 3, least: Decimal | None = None) -> str:
    """CTEs t, z (sizes), s (dataset, itemset, len, c) and w (one row for each itemset: c_<d>, n_<d>).

    least: items below it in every dataset are left out, as no answer has them.
    Without ``max_len`` itemsets grow by recursion (the statement has to begin
    with WITH RECURSIVE), and whole itemsets below ``least`` in every dataset
    are left out as well.
    """
    keep = f"WHERE c * 1000000 >= {_e6(least)} * n" if least else ""
    parts = ["SELECT dataset, item AS itemset, 1 AS len, count(*) AS c FROM x GROUP BY ALL"]
    if max_len is None:
        often = f"QUALIFY max(c * 1000000 >= {_e6(least)} * n) OVER (PARTITION BY itemset)" if least else ""
        grown = f"""g AS (SELECT dataset, tid, item AS itemset, item AS last, 1 AS len FROM x UNION ALL SELECT dataset, tid, itemset, last, len FROM (
SELECT g.dataset, g.tid, g.itemset || '|' || x.item AS itemset, x.item AS last, g.len + 1 AS len, z.n, count(*) OVER (PARTITION BY g.dataset, g.itemset, x.item) AS c FROM g JOIN x ON g.dataset = x.dataset AND g.tid = x.tid AND x.item > g.last JOIN z ON z.dataset = g.dataset) {often}),
"""
        parts = ["SELECT dataset, itemset, len, count(*) AS c FROM g GROUP BY ALL"]
    else:
        grown = ""
    if max_len is not None and max_len > 1:
        parts.append("SELECT a.dataset, a.item || '|' || b.item AS itemset, 2 AS len, count(*) AS c FROM x a JOIN x b ON a.dataset = b.dataset AND a.tid = b.tid AND a.item < b.item GROUP BY ALL")
    if max_len is not None and max_len > 2:
        parts.append("SELECT a.dataset, a.item || '|' || b.item || '|' || d.item AS itemset, 3 AS len, count(*) AS c FROM x a JOIN x b ON a.dataset = b.dataset AND a.tid = b.tid AND a.item < b.item JOIN x d ON b.dataset = d.dataset AND b.tid = d.tid AND b.item < d.item GROUP BY ALL")
    names = ", ".join(f"'{d}'" for d in datasets)
    return f"""t AS MATERIALIZED (SELECT * FROM ({GROUP_SQL[group]}) WHERE dataset IN ({names})), z AS (SELECT dataset, count(DISTINCT tid) AS n FROM t GROUP BY ALL),
x AS MATERIALIZED (SELECT t.* FROM t JOIN (SELECT DISTINCT item FROM (SELECT dataset, item, count(*) AS c FROM t GROUP BY ALL) JOIN z USING (dataset) {keep}) USING (item)),
{grown}s AS MATERIALIZED ({' UNION ALL '.join(parts)}),
w AS (SELECT itemset, len, {', '.join(f"max(c) FILTER (dataset = '{d}') AS c_{d}" for d in datasets)}, {', '.join(f"(SELECT max(n) FROM z WHERE dataset = '{d}') AS n_{d}" for d in datasets)} FROM s GROUP BY itemset, len)"""


def _least_positive(q: MiningQuery) -> Decimal | None:
    found = [c.threshold for clause in clauses_of(q.condition) for c in clause if c.positive]
    return min(found) if found else None


def answer_sql(group: str, q: MiningQuery, fill: str = "necessary") -> str:
    columns = q.grid().columns
    shown = []
    for d in q.datasets:
        if fill == "complete":
            shown.append(f"coalesce(c_{d}, 0) AS cnt_{d}")
        else:
            asks = " OR ".join(column_sql(c) for c in columns if c.get(d) is not None) or "false"
            shown.append(f"CASE WHEN {asks} THEN coalesce(c_{d}, -1) ELSE -1 END AS cnt_{d}")
    return f"WITH {'RECURSIVE ' if q.max_len is None else ''}{counts_sql(group, q.datasets, q.max_len, _least_positive(q))} SELECT itemset, len, {', '.join(shown)}, {', '.join(f'n_{d}' for d in q.datasets)} FROM w WHERE {condition_sql(q.condition)}"


def union_sql(group: str, queries: list[MiningQuery]) -> str:
    return " UNION ALL ".join(f"SELECT {i} AS query_id, * FROM ({answer_sql(group, q)})" for i, q in enumerate(queries))


def values_sql(names: list[str], rows: list[tuple]) -> str:
    def literal(x) -> str:
        return "NULL" if x is None else f"'{x}'" if isinstance(x, str) else str(x).lower() if isinstance(x, bool) else str(x)

    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(literal, r)) + ')' for r in rows)}) AS v({', '.join(names)})"
