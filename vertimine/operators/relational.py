"""Operators around the miners: predicates, rankings, segments, bins, set algebra, samples, and the SQL surface.

Results are (itemset, k, support) with bar-joined names; baskets are (tid, item)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from vertimine.operators.families import as_array, shorter, support_of
from vertimine.operators.frequent import mine_frequent


def containing(result: DataFrame, some: list[str] = (), none: list[str] = (), shortest: int = 1, longest: int | None = None) -> DataFrame:
    """Itemsets that hold every item of ``some`` and none of ``none``, by length."""
    r = as_array(result).where(F.col("k") >= shortest)
    if longest is not None:
        r = r.where(F.col("k") <= longest)
    for item in some:
        r = r.where(F.array_contains("items", item))
    for item in none:
        r = r.where(~F.array_contains("items", item))
    return r.select("itemset", "k", "support")


def top_itemsets(result: DataFrame, n: int, *, shortest: int = 1) -> DataFrame:
    """The n itemsets of largest support; longer ones first among equals, then by name."""
    return result.where(F.col("k") >= shortest).orderBy(F.desc("support"), F.desc("k"), "itemset").limit(n)


def top_by_length(result: DataFrame, n: int) -> DataFrame:
    """The n itemsets of largest support of each length, with their place."""
    place = F.row_number().over(Window.partitionBy("k").orderBy(F.desc("support"), "itemset"))
    return result.withColumn("place", place).where(F.col("place") <= n).select("itemset", "k", "support", "place")


def rule_measures(rules: DataFrame, frequent: DataFrame, baskets: int) -> DataFrame:
    """Rules with lift and leverage from their consequents' supports."""
    c = frequent.select(F.col("itemset").alias("consequent"), F.col("support").alias("sy"))
    r = rules.join(c, "consequent")
    return r.select("antecedent", "consequent", "support", "confidence", (F.col("confidence") * baskets / F.col("sy")).alias("lift"), (F.col("support") / baskets - F.col("support") / F.col("confidence") / baskets * F.col("sy") / baskets).alias("leverage"))


def segment_supports(long: DataFrame, segments: DataFrame, columns: list[str], how: str = "cube") -> DataFrame:
    """(item, columns, level, support) of items by segments of baskets with totals; ``segments`` has tid and the columns, one row a basket. how: cube or rollup."""
    joined = long.join(segments.select("tid", *columns), "tid")
    per = joined.groupBy("item", *columns).agg(F.count("*").alias("n"))  # counted by finest segment first, so totals add few rows
    sets = f"{how}({', '.join(columns)})"
    return per.sparkSession.sql(f"SELECT item, {', '.join(columns)}, grouping_id() AS level, sum(n) AS support FROM {{per}} GROUP BY item, {sets}", per=per)


def pivot_supports(long: DataFrame, segments: DataFrame, column: str, values: list) -> DataFrame:
    """One row an item, one column a segment; null where an item has none."""
    return long.join(segments.select("tid", column), "tid").groupBy("item").pivot(column, values).agg(F.count("tid"))


def unpivot_items(df: DataFrame, tid: str, columns: list[str]) -> DataFrame:
    """(tid, item) of column=value items from a wide table."""
    wide = df.select(F.col(tid).cast("long").alias("tid"), *[F.col(c).cast("string").alias(c) for c in columns])
    return wide.unpivot("tid", columns, "name", "value").where("value is not null").select("tid", F.concat_ws("=", "name", "value").alias("item")).distinct()


def binned_items(df: DataFrame, tid: str, column: str, low: float, high: float, bins: int) -> DataFrame:
    """(tid, item) of equal-width bins; 0 below and bins+1 from ``high`` on."""
    at = F.expr(f"width_bucket(cast({column} AS double), {low}D, {high}D, {bins})")
    return df.where(F.col(column).isNotNull()).select(F.col(tid).cast("long").alias("tid"), F.concat(F.lit(f"{column}#"), at.cast("string")).alias("item")).distinct()


def session_baskets(events: DataFrame, who: str, ts: str, item: str, gap: str = "6 hours") -> DataFrame:
    """(who, session, start, end, item) by interval: a window marks where a pause longer than the gap begins a session."""
    w = Window.partitionBy(who).orderBy(ts)
    new = F.when(F.lag(ts).over(w).isNull() | (F.col(ts) > F.lag(ts).over(w) + F.expr(f"INTERVAL {gap}")), 1).otherwise(0)
    marked = events.where(F.col(ts).isNotNull()).withColumn("new", new)
    return marked.withColumn("session", F.sum("new").over(w)).groupBy(who, "session").agg(F.min(ts).alias("start"), F.max(ts).alias("end"), F.count("*").alias("events"), F.array_sort(F.collect_set(item)).alias("items"))


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """left's rows with the latest ``value`` of right at or before their time (of equal times the largest value): one union and one window, no join."""
    rows = left.select(key, ts, F.lit(1).alias("side"), F.struct(*left.columns).alias("row"), F.lit(None).cast(right.schema[value].dataType).alias("v"))
    rows = rows.unionByName(right.where(F.col(value).isNotNull()).select(key, ts, F.lit(0).alias("side"), F.lit(None).cast(rows.schema["row"].dataType).alias("row"), F.col(value).alias("v")))
    w = Window.partitionBy(key).orderBy(ts, "side", "v").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("last", F.last("v", ignorenulls=True).over(w)).where("side = 1").select("row.*", F.col("last").alias(f"last_{value}"))


def within(points: DataFrame, ranges: DataFrame, x: str, low: str, high: str, width: float) -> DataFrame:
    """Points and the ranges [low, high) they lie in. Both meet under cells of ``width``, so it is an equi-join: a point has one cell, a range those it
    reaches over (choose a width near the usual length of a range). Null ends and points are in nothing."""
    cell = lambda c: F.floor(F.col(c) / F.lit(width))
    p = points.where(F.col(x).isNotNull()).withColumn("cell", cell(x))
    r = ranges.where(F.col(low) < F.col(high)).withColumn("cell", F.explode(F.sequence(cell(low), cell(high))))
    return p.join(r, "cell").where((F.col(x) >= F.col(low)) & (F.col(x) < F.col(high))).drop("cell")


def planning_estimates(long: DataFrame, error: float = 0.02) -> DataFrame:
    """(records, items, median_support, heaviest) from sketches in one pass and one small aggregate, for choosing a layout before anything is exact:
    distinct counts by HyperLogLog, the median item support by an approximate percentile."""
    per = long.groupBy("item").agg(F.count("*").alias("s"))
    items = per.agg(F.percentile_approx("s", 0.5, 10_000).alias("median_support"), F.max("s").alias("heaviest"))
    return long.agg(F.approx_count_distinct("tid", error).alias("records"), F.approx_count_distinct("item", error).alias("items")).join(items)


def compare_families(frequent: DataFrame, closed: DataFrame, maximal: DataFrame) -> DataFrame:
    """name, n of what set algebra says of three results: maximal within closed within frequent, and the sizes of the differences."""
    part = lambda df, name: df.agg(F.lit(name).alias("name"), F.count("*").alias("n"))
    f, c, m = (x.select("itemset", "support") for x in (frequent, closed, maximal))
    return (part(c.exceptAll(f), "closed_not_frequent").unionByName(part(m.exceptAll(c), "maximal_not_closed")).unionByName(part(c.intersect(m), "closed_and_maximal"))
            .unionByName(part(f.subtract(c), "frequent_not_closed")).unionByName(part(c.subtract(m), "closed_not_maximal")))


def sampled_frequent(long: DataFrame, minsup: str, one_in: int = 4, slack: float = 0.8) -> DataFrame:
    """All frequent itemsets from a sample of the baskets and one count over all of them.

    The sample (by a hash of tid) is mined at a lowered share. Its sets and their border, the smallest sets
    outside, are counted in full. If no border set is frequent the result is whole; if one is, all baskets are mined."""
    from vertimine.operators.encode import to_abs
    from vertimine.plans.workloads import fraction

    long = long.where("tid is not null and item is not null").distinct()
    need = to_abs(minsup, long.select("tid").distinct().count())
    sample = long.where(F.pmod(F.xxhash64("tid"), F.lit(one_in)) == 0)
    found = as_array(mine_frequent(sample, fraction(minsup) * fraction(str(slack)))).select("items").persist()
    singles = long.groupBy("item").agg(F.count("*").alias("support")).where(F.col("support") >= need).select(F.array("item").alias("items"))
    head, last = F.slice("items", 1, F.size("items") - 1), F.element_at("items", -1)
    x = found.select(head.alias("head"), last.alias("x"))
    made = x.join(x.withColumnRenamed("x", "y"), "head").where("x < y").select(F.concat("head", F.array("x", "y")).alias("items"))
    inner = made.select("items", F.explode(shorter("items")).alias("part")).join(found.select(F.col("items").alias("part")), "part", "left_semi")
    whole = inner.groupBy("items").agg(F.count("*").alias("n")).where(F.col("n") == F.size("items")).select("items")
    border = whole.unionByName(singles).join(found, "items", "left_anti").withColumn("inside", F.lit(False))
    asked = found.withColumn("inside", F.lit(True)).unionByName(border).select(F.array_join("items", "|").alias("itemset"), F.size("items").alias("k"), "inside")
    counted = asked.join(support_of(long, asked.select("itemset")), "itemset").where(F.col("support") >= need).persist()
    if not counted.where("not inside").isEmpty():
        return mine_frequent(long, minsup)
    return counted.select("itemset", "k", "support")


def register_sql(spark: SparkSession, frequent: DataFrame, closed: DataFrame, maximal: DataFrame) -> None:
    """Views frequent, closed and maximal, and the table function itemset_subsets(itemset, size)."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="subset string")
    class Subsets:
        def eval(self, itemset: str, size: int):
            from itertools import combinations

            for some in combinations((itemset or "").split("|"), size):
                yield ("|".join(some),)

    spark.udtf.register("itemset_subsets", Subsets)
    for name, df in (("frequent", frequent), ("closed", closed), ("maximal", maximal)):
        df.createOrReplaceTempView(name)
