"""Brute-force DuckDB SQL for the same results: every frequent set by recursion, then the wanted ones."""

from __future__ import annotations

SEP = "chr(31)"


def frequent_cte(t: str, share: str) -> str:
    """CTEs up to sup(itemset, k, support): all frequent sets, labels joined by chr(31) in byte order."""
    return f"""WITH RECURSIVE t AS MATERIALIZED (SELECT tid, item FROM ({t}) WHERE item IS NOT NULL AND item <> ''),
    ms AS MATERIALIZED (SELECT CAST(ceil(CAST({share} AS DECIMAL(18, 6)) * count(DISTINCT tid)) AS BIGINT) AS m, count(DISTINCT tid) AS n FROM t),
    ft AS MATERIALIZED (SELECT tid, item FROM t WHERE item IN (SELECT item FROM t GROUP BY item HAVING count(*) >= (SELECT m FROM ms))),
    occ AS (
        SELECT item AS itemset, item AS last, 1 AS k, tid FROM ft
        UNION ALL
        SELECT itemset, last, k, tid FROM (
            SELECT o.itemset || {SEP} || x.item AS itemset, x.item AS last, o.k + 1 AS k, o.tid, count(*) OVER (PARTITION BY o.itemset, x.item) AS c
            FROM occ o JOIN ft x ON x.tid = o.tid AND x.item > o.last)
        WHERE c >= (SELECT m FROM ms)),
    sup AS MATERIALIZED (SELECT itemset, k, count(*) AS support FROM occ GROUP BY 1, 2),
    items AS MATERIALIZED (SELECT itemset, k, support, string_split(itemset, {SEP}) AS l FROM sup),
    less AS MATERIALIZED (SELECT itemset, support, l[p] AS gone, array_to_string(list_concat(l[1:p - 1], l[p + 1:]), {SEP}) AS rest FROM (SELECT *, unnest(range(1, k + 1)) AS p FROM items WHERE k > 1)),
    mfi AS MATERIALIZED (SELECT itemset, k, support FROM sup WHERE itemset NOT IN (SELECT rest FROM less))"""


def text(column: str = "itemset") -> str:
    return f"replace(replace(replace({column}, '\\', '\\\\'), ',', '\\,'), {SEP}, ',')"


def patterns(t: str, share: str, which: str = "mfi", where: str = "true", tail: str = "") -> str:
    """which: 'mfi' or 'sup' (all frequent sets)."""
    return f"{frequent_cte(t, share)}\n    SELECT {text()} AS itemset, CAST(k AS BIGINT) AS n_items, support FROM {which} WHERE {where} {tail}"


def longest(t: str, share: str) -> str:
    return patterns(t, share, where="k = (SELECT max(k) FROM sup)")


def rules(t: str, share: str, confidence: float) -> str:
    """Every frequent set minus one item -> that item."""
    return f"""{frequent_cte(t, share)}
    SELECT {text('r.rest')} AS antecedent, {text('r.gone')} AS consequent, r.support AS support, round(r.support / a.support, 6) AS confidence
    FROM less r JOIN sup a ON a.itemset = r.rest WHERE r.support >= {confidence} * a.support"""
