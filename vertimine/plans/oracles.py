"""DuckDB SQL that mines by intersecting transaction lists level by level: independent of diff lists and of any search order."""

from __future__ import annotations

from vertimine.plans.workloads import duckdb_sql, fraction

LEVELS = 12


def levels_sql(workload: str, minsup: str | int, levels: int = LEVELS) -> str:
    """CTEs up to ``family``: s (items in name order), k, c (support), p (support of the prefix)."""
    need = str(int(minsup)) if isinstance(minsup, int) else f"(SELECT (count(DISTINCT tid) * {fraction(minsup).numerator} + {fraction(minsup).denominator - 1}) // {fraction(minsup).denominator} FROM long)"
    out = [f"WITH long AS MATERIALIZED ({duckdb_sql(workload)})", f"need AS MATERIALIZED (SELECT {need} AS m)", "b AS MATERIALIZED (SELECT tid, item FROM long WHERE item IN (SELECT item FROM long GROUP BY item HAVING count(*) >= (SELECT m FROM need)))",
           "l1 AS MATERIALIZED (SELECT [item] AS s, item AS last, tid FROM b)", "f1 AS MATERIALIZED (SELECT s, count(*) AS c, (SELECT count(DISTINCT tid) FROM long) AS p FROM l1 GROUP BY s)"]
    for k in range(2, levels + 1):
        out += [f"c{k} AS MATERIALIZED (SELECT list_append(l.s, b.item) AS s, l.s AS o, b.item AS last, b.tid FROM l{k - 1} l JOIN b ON l.tid = b.tid AND b.item > l.last)",
                f"f{k} AS MATERIALIZED (SELECT g.s, g.c, f.c AS p FROM (SELECT s, o, count(*) AS c FROM c{k} GROUP BY s, o HAVING count(*) >= (SELECT m FROM need)) g JOIN f{k - 1} f ON f.s = g.o)",
                f"l{k} AS MATERIALIZED (SELECT s, last, tid FROM c{k} WHERE s IN (SELECT s FROM f{k}))"]
    out.append("family AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT s, {k} AS k, c, p FROM f{k}" for k in range(1, levels + 1)) + ")")
    out.append("sup AS (SELECT list_filter(y.s, lambda x, i: i <> j) AS s, y.c FROM (SELECT s, c, unnest(range(1, len(s) + 1)) AS j FROM family) y)")
    out.append("closed AS (SELECT * FROM family f WHERE NOT EXISTS (SELECT 1 FROM sup WHERE sup.s = f.s AND sup.c = f.c))")
    out.append("maximal AS (SELECT * FROM family f WHERE NOT EXISTS (SELECT 1 FROM sup WHERE sup.s = f.s))")
    return ", ".join(out)


FORM = "array_to_string(s, '|') AS itemset, k::INT AS k, c::BIGINT AS support"


def family_sql(workload: str, minsup: str | int, family: str = "family", max_k: int | None = None, select: str = FORM, levels: int = LEVELS) -> str:
    where = f" WHERE k <= {max_k}" if max_k else ""
    return f"{levels_sql(workload, minsup, max_k or levels)} SELECT {select} FROM {family}{where}"


#: each split of a family set in two parts: antecedent x, consequent y, by the bits of a number
PARTS = "parts AS (SELECT s, c, list_filter(s, lambda i, j: (m >> (j - 1)) & 1 = 1) AS x, list_filter(s, lambda i, j: (m >> (j - 1)) & 1 = 0) AS y FROM (SELECT s, c, unnest(range(1, (1 << len(s)) - 1)) AS m FROM family WHERE k > 1) q)"
