"""Experiment workloads: SQL for (tid, item) baskets that Spark and DuckDB both run."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
STATUS, PRIORITY, PRICE = ("O", "F", "P"), (1, 2, 3, 4, 5), (50000, 100000, 150000, 200000, 250000)


def _profile() -> str:
    parts = [f"SELECT o_orderkey AS tid, 'status!={v}' AS item FROM {{orders}} WHERE o_orderstatus <> '{v}'" for v in STATUS]
    parts += [f"SELECT o_orderkey, 'priority!={v}' FROM {{orders}} WHERE substr(o_orderpriority, 1, 1) <> '{v}'" for v in PRIORITY]
    parts += [f"SELECT o_orderkey, 'price>={v // 1000:03d}k' FROM {{orders}} WHERE o_totalprice >= {v}" for v in PRICE]
    return "SELECT DISTINCT tid, item FROM (" + " UNION ALL ".join(parts) + ") q"


#: items in at least 0.8 of the orders, of 13
COMMON = f"SELECT item FROM ({_profile()}) b GROUP BY item HAVING count(*) * 10 >= 8 * (SELECT count(*) FROM {{orders}})"
_TOKENS = "SELECT DISTINCT {key} AS tid, item FROM (SELECT {key}, {{explode}}(regexp_extract_all(lower(coalesce(text, '')), '[a-z]+', 0)) AS item FROM {{{table}}}) q"
_DOC = _TOKENS.format(key="doc_id", table="documents")
RUNNING = {1: "ACTW", 2: "CDW", 3: "ACTW", 4: "ACDW", 5: "ACDTW", 6: "CDT"}

#: five items of customers, as dense as those of the running example
CUSTOMER = {"A": "c_acctbal >= 2500", "C": "c_custkey IS NOT NULL", "D": "c_nationkey < 17", "T": "c_mktsegment <> 'BUILDING' AND c_nationkey >= 4", "W": "c_mktsegment <> 'MACHINERY'"}

SQL = {
    "W1": "SELECT DISTINCT l_orderkey AS tid, p_brand AS item FROM {lineitem} l JOIN {part} p ON l.l_partkey = p.p_partkey",
    "W2": "SELECT DISTINCT l_orderkey AS tid, p_name AS item FROM {lineitem} l JOIN {part} p ON l.l_partkey = p.p_partkey",
    "W3": "SELECT DISTINCT l_orderkey AS tid, CAST(l_partkey AS VARCHAR(20)) AS item FROM {lineitem}",
    "W4": "SELECT DISTINCT o_custkey AS tid, p_brand AS item FROM {orders} o JOIN {lineitem} l ON o.o_orderkey = l.l_orderkey JOIN {part} p ON l.l_partkey = p.p_partkey",
    "W5": "SELECT DISTINCT o_custkey AS tid, p_name AS item FROM {orders} o JOIN {lineitem} l ON o.o_orderkey = l.l_orderkey JOIN {part} p ON l.l_partkey = p.p_partkey",
    "W6": _profile(),
    "W7": f"SELECT tid, item FROM ({_profile()}) a WHERE item NOT IN ({COMMON})",
    "W8": "SELECT DISTINCT tid, item FROM (" + " UNION ALL ".join(f"SELECT p_partkey AS tid, concat('{k}=', {e}) AS item FROM {{part}}" for k, e in (("b", "p_brand"), ("t", "p_type"), ("n1", "split_part(p_name, ' ', 1)"), ("n2", "split_part(p_name, ' ', 2)"), ("z", "CAST(floor(p_size / 10) AS INT)"))) + ") q",
    "W9": _DOC,
    "W10": "SELECT DISTINCT user_id * 100000 + datediff({day}DATE '1970-01-01', CAST(ts AS DATE)) AS tid, event_type AS item FROM {events}",
    "W11": "SELECT DISTINCT user_id AS tid, {json_k} AS item FROM {events} WHERE {json_k} IS NOT NULL",
    "W12": "SELECT vec_id AS tid, concat('c', CAST(i AS VARCHAR(9))) AS item FROM {components} WHERE x > 0",
    "W13": "SELECT DISTINCT page_id AS tid, lower(item) AS item FROM (SELECT page_id, {explode}(regexp_extract_all(html, '<([a-zA-Z][a-zA-Z0-9]*)', 1)) AS item FROM {pages}) q",
    "W15": f"SELECT tid, item FROM ({_DOC}) a WHERE tid IN (SELECT doc_id FROM {{labels}}) UNION ALL SELECT doc_id, concat('quality=', CAST(quality AS VARCHAR(9))) FROM {{labels}} UNION ALL SELECT doc_id, concat('toxic=', CAST(toxic AS VARCHAR(9))) FROM {{labels}}",
    "W16": _TOKENS.format(key="conv_id", table="conversations"),
    "W14": "SELECT DISTINCT tid, item FROM (" + " UNION ALL ".join(f"SELECT c_custkey AS tid, '{i}' AS item FROM {{customer}} WHERE {held}" for i, held in CUSTOMER.items()) + ") q",
}


def _fill(sql: str, table, **more: str) -> str:
    for name in TABLES:
        sql = sql.replace(f"{{{name}}}", table(name))
    for k, v in more.items():
        sql = sql.replace(f"{{{k}}}", v)
    return sql


def duckdb_sql(workload: str) -> str:
    return _fill(SQL[workload], lambda t: t, explode="unnest", json_k="json_extract_string(props, '$.k')", day="'day', ", components="(SELECT vec_id, unnest(range(0, 64)) AS i, unnest(embedding) AS x FROM embeddings) q")


def baskets(spark: SparkSession, sf_dir: str, workload: str) -> DataFrame:
    """Distinct (tid, item) of a workload."""
    at = lambda t: f"parquet.`{sf_dir}/{t}.parquet`"
    sql = _fill(SQL[workload], at, explode="explode", json_k="get_json_object(props, '$.k')", components=f"(SELECT vec_id, posexplode(embedding) AS (i, x) FROM {at('embeddings')}) q")
    sql = sql.replace("datediff({day}DATE '1970-01-01', CAST(ts AS DATE))", "datediff(CAST(ts AS DATE), DATE '1970-01-01')")
    if workload == "W7":  # asked once: the optimizer would plan and broadcast it anew in each branch of the union
        common = _fill(COMMON, at)
        known = ", ".join("'" + r.item + "'" for r in spark.sql(common).collect())
        sql = sql.replace(common, known or "SELECT '' WHERE false")
    return spark.sql(sql).selectExpr("CAST(tid AS BIGINT) AS tid", "CAST(item AS STRING) AS item")


def fraction(share: str | Fraction | int) -> Fraction:
    return Fraction(str(share)) if not isinstance(share, Fraction) else share
