"""Queries of the relational operators around the miners, with their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from vertimine.operators import families as A
from vertimine.operators import relational as R
from vertimine.operators.closed import mine_closed
from vertimine.operators.frequent import mine_frequent
from vertimine.operators.maximal import mine_maximal
from vertimine.plans.oracles import FORM, PARTS, levels_sql
from vertimine.plans.workloads import baskets, duckdb_sql

Q: dict = {}
W6 = levels_sql("W6", "0.3", 9)


def _add(name: str, sql: str):
    def keep(make):
        Q[name] = (make, sql)
        return make

    return keep


def _read(spark, d, table):
    return spark.read.parquet(f"{d}/{table}.parquet")


@_add("pattern_filter_W6", f"{W6} SELECT {FORM} FROM family WHERE list_contains(s, 'price>=100k') AND NOT list_contains(s, 'status!=P') AND k BETWEEN 2 AND 5")
def pattern_filter(spark, d):
    return R.containing(mine_frequent(baskets(spark, d, "W6"), "0.3"), ["price>=100k"], ["status!=P"], 2, 5)


@_add("top_itemsets_W6", f"{W6} SELECT {FORM} FROM family WHERE k >= 2 ORDER BY c DESC, k DESC, itemset LIMIT 20")
def top_itemsets(spark, d):
    return R.top_itemsets(mine_frequent(baskets(spark, d, "W6"), "0.3"), 20, shortest=2)


@_add("top_by_length_W6", f"{W6} SELECT * FROM (SELECT {FORM}, row_number() OVER (PARTITION BY k ORDER BY c DESC, array_to_string(s, '|'))::INT AS place FROM family) q WHERE place <= 3")
def top_by_length(spark, d):
    return R.top_by_length(mine_frequent(baskets(spark, d, "W6"), "0.3"), 3)


@_add("rule_measures_W6", f"{W6}, {PARTS}, n AS (SELECT count(DISTINCT tid) AS n FROM long) SELECT array_to_string(p.x, '|') AS antecedent, array_to_string(p.y, '|') AS consequent, p.c::BIGINT AS support, round(p.c / a.c * n / b.c, 6) AS lift, round(p.c / n - a.c / n * (b.c / n), 6) AS leverage FROM n, parts p JOIN family a ON a.s = p.x JOIN family b ON b.s = p.y WHERE p.c / a.c > 0.8")
def rule_measures(spark, d):
    b = baskets(spark, d, "W6")
    f = mine_frequent(b, "0.3").persist()
    out = R.rule_measures(A.association_rules(f, 0.8), f, b.select("tid").distinct().count())
    return out.select("antecedent", "consequent", "support", F.round("lift", 6).alias("lift"), F.round("leverage", 6).alias("leverage"))


SEGMENTS = "SELECT o_orderkey AS tid, o_orderstatus AS status, substr(o_orderpriority, 1, 1) AS priority FROM orders"


def _segments(spark, d):
    return _read(spark, d, "orders").select(F.col("o_orderkey").alias("tid"), F.col("o_orderstatus").alias("status"), F.substring("o_orderpriority", 1, 1).alias("priority"))


for _how in ("cube", "rollup"):
    _add(f"segment_{_how}_W1", f"SELECT item, status, priority, grouping_id({'' if _how == 'cube' else 'item, '}status, priority)::BIGINT AS level, count(*)::BIGINT AS support FROM ({duckdb_sql('W1')}) b JOIN ({SEGMENTS}) s USING (tid) GROUP BY item, {_how}(status, priority)")(
        lambda spark, d, how=_how: R.segment_supports(baskets(spark, d, "W1"), _segments(spark, d), ["status", "priority"], how).select("item", "status", "priority", F.col("level").cast("long").alias("level"), "support"))


@_add("segment_pivot_W1", f"SELECT item, " + ", ".join(f"nullif(count(*) FILTER (status = '{v}'), 0) AS {v}" for v in "FOP") + f" FROM ({duckdb_sql('W1')}) b JOIN ({SEGMENTS}) s USING (tid) GROUP BY item")
def segment_pivot(spark, d):
    return R.pivot_supports(baskets(spark, d, "W1"), _segments(spark, d), "status", ["F", "O", "P"])


@_add("unpivot_items", "SELECT DISTINCT p_partkey AS tid, 'p_brand=' || p_brand AS item FROM part UNION SELECT p_partkey, 'p_type=' || p_type FROM part")
def unpivot_items(spark, d):
    return R.unpivot_items(_read(spark, d, "part"), "p_partkey", ["p_brand", "p_type"])


@_add("binned_items", "SELECT DISTINCT o_orderkey AS tid, 'o_totalprice#' || CASE WHEN o_totalprice < 0 THEN 0 WHEN o_totalprice >= 500000 THEN 11 ELSE floor(o_totalprice / 50000)::INT + 1 END AS item FROM orders")
def binned_items(spark, d):
    return R.binned_items(_read(spark, d, "orders"), "o_orderkey", "o_totalprice", 0, 500000, 10)


MARKED = "SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts > lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)"


@_add("session_baskets", f"SELECT user_id, session::BIGINT AS session, count(*) AS events, array_to_string(list_sort(list(DISTINCT event_type)), '|') AS items FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM ({MARKED}) m) q GROUP BY user_id, session")
def session_baskets(spark, d):
    return R.session_baskets(_read(spark, d, "events"), "user_id", "ts", "event_type").select("user_id", "session", "events", F.array_join("items", "|").alias("items"))


@_add("as_of_purchase", "SELECT e.event_id, (SELECT max(p.event_type || ':' || p.event_id) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts = (SELECT max(o.ts) FROM events o WHERE o.user_id = e.user_id AND o.event_type = 'purchase' AND o.ts <= e.ts)) AS last_bought FROM events e")
def as_of_purchase(spark, d):
    e = _read(spark, d, "events")
    bought = e.where("event_type = 'purchase'").withColumn("bought", F.concat_ws(":", "event_type", F.col("event_id").cast("string")))
    return R.as_of(e.select("event_id", "user_id", "ts"), bought, "user_id", "ts", "bought").select("event_id", "last_bought")


@_add("compare_families_W6", f"{W6} SELECT 'closed_not_frequent' AS name, 0::BIGINT AS n UNION ALL SELECT 'maximal_not_closed', count(*) FROM maximal m WHERE m.s NOT IN (SELECT s FROM closed) UNION ALL SELECT 'closed_and_maximal', count(*) FROM maximal UNION ALL SELECT 'frequent_not_closed', (SELECT count(*) FROM family) - (SELECT count(*) FROM closed) UNION ALL SELECT 'closed_not_maximal', (SELECT count(*) FROM closed) - (SELECT count(*) FROM maximal)")
def compare_families(spark, d):
    b = baskets(spark, d, "W6").persist()
    return R.compare_families(mine_frequent(b, "0.3"), mine_closed(b, "0.3"), mine_maximal(b, "0.3"))


for _w, _s, _l in (("W1", "0.005", 5), ("W6", "0.5", 9)):
    _add(f"sampled_frequent_{_w}", f"{levels_sql(_w, _s, _l)} SELECT {FORM} FROM family")(lambda spark, d, w=_w, s=_s: R.sampled_frequent(baskets(spark, d, w), s))


@_add("sql_surface_W6", f"{W6} SELECT array_to_string(g.s, '|') AS subset, count(*) AS holders FROM maximal m JOIN f2 g ON list_has_all(m.s, g.s) GROUP BY 1")
def sql_surface(spark, d):
    b = baskets(spark, d, "W6").persist()
    R.register_sql(spark, mine_frequent(b, "0.3"), mine_closed(b, "0.3"), mine_maximal(b, "0.3"))
    return spark.sql("SELECT s.subset, count(*) AS holders FROM maximal m, LATERAL itemset_subsets(m.itemset, 2) s JOIN frequent f ON f.itemset = s.subset GROUP BY s.subset")


BANDS = [(k, 25_000.0 * k, 25_000.0 * k + 60_000.0) for k in range(20)]


@_add("price_bands", f"SELECT band, count(*) AS orders, sum(o_orderkey)::BIGINT AS keys FROM orders JOIN (VALUES {', '.join(map(str, BANDS))}) v(band, low, high) ON o_totalprice >= low AND o_totalprice < high GROUP BY band")
def price_bands(spark, d):
    """Overlapping price ranges as a range join."""
    bands = spark.createDataFrame(BANDS, "band int, low double, high double")
    return R.within(_read(spark, d, "orders").select("o_orderkey", "o_totalprice"), bands, "o_totalprice", "low", "high", 50_000.0).groupBy("band").agg(F.count("*").alias("orders"), F.sum("o_orderkey").alias("keys"))


for _w in ("W1", "W6", "W9"):
    @_add(f"planning_estimates_{_w}", "SELECT true AS records, true AS items, true AS median_support, true AS heaviest")
    def planning_estimates(spark, d, w=_w):
        """Whether each estimate is within a tenth of the exact figure."""
        b = baskets(spark, d, w)
        exact = b.groupBy("item").agg(F.count("*").alias("s")).agg(F.count("*").alias("i"), F.percentile_approx("s", 0.5, 1_000_000).alias("m"), F.max("s").alias("h")).join(b.agg(F.count_distinct("tid").alias("r")))
        near = lambda x, y: F.abs(F.col(x) - F.col(y)) <= F.greatest(F.lit(1), F.col(y) * 0.1)
        return R.planning_estimates(b).join(exact).select(*[near(x, y).alias(x) for x, y in (("records", "r"), ("items", "i"), ("median_support", "m"), ("heaviest", "h"))])


def queries() -> dict:
    return {k: make for k, (make, _) in Q.items()}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in Q.items()}
