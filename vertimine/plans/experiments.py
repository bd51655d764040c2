"""Experiments over grids of minimum supports: one mining run at the lowest share answers every higher one.

``python -m vertimine.plans.experiments [sf_dir]`` times the miners and baselines and prints one line a cell."""

from __future__ import annotations

import sys

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.operators import baselines as B
from vertimine.operators import metrics as M
from vertimine.operators.closed import mine_closed
from vertimine.operators.encode import encode, encode_grid, to_abs
from vertimine.operators.families import shorter
from vertimine.operators.frequent import mine_frequent, run_frequent
from vertimine.operators.maximal import mine_maximal
from vertimine.plans.oracles import levels_sql
from vertimine.plans.workloads import baskets, duckdb_sql, fraction

#: shares from high to low, and the levels that the SQL goes to
GRIDS = {"W1": (("0.02", "0.005", "0.002", "0.001"), 6), "W2": (("0.01", "0.005", "0.002"), 5), "W4": (("0.7", "0.6", "0.5", "0.4"), 7), "W5": (("0.3", "0.2", "0.15"), 5), "W6": (("0.9", "0.7", "0.5", "0.3", "0.2"), 11),
    "W8": (("0.05", "0.01"), 5), "W10": (("0.1", "0.05"), 6), "W11": (("0.5", "0.3"), 5), "W7": (("0.5", "0.3"), 8), "W9": (("0.6", "0.5", "0.4"), 9), "W12": (("0.54", "0.5"), 3), "W16": (("0.8", "0.7"), 7)}


def thresholds(grid, n: int):
    """Literal array of (share, need); exploding it beside a row is a map step and needs no join."""
    return F.array(*[F.struct(F.lit(s).alias("share"), F.lit(to_abs(s, n)).cast("long").alias("need")) for s in grid])


def _at_shares(found: DataFrame, grid, n: int) -> DataFrame:
    return found.withColumn("t", F.explode(thresholds(grid, n))).where("support >= t.need").select("*", "t.share", "t.need").drop("t")


def root_sizes(long: DataFrame, grid) -> DataFrame:
    """share, items, tid_entries, diff_entries: entries at the root in both forms as the threshold falls."""
    long = long.where("tid is not null and item is not null").distinct()
    n = long.select("tid").distinct().count()
    r = _at_shares(long.groupBy("item").agg(F.count("*").alias("support")), grid, n)
    return r.groupBy("share").agg(F.count("*").alias("items"), F.sum("support").alias("tid_entries"), F.sum(n - F.col("support")).alias("diff_entries"))


def _lowest(long: DataFrame, grid, order: str = "support_asc"):
    e = encode(long, grid[-1], order)
    return e, run_frequent(e, "diffs")


def list_sizes(long: DataFrame, grid, order: str = "support_asc") -> DataFrame:
    """share, k, itemsets, tid_entries, diff_entries: mean list lengths by length follow by division.

    Diff lists depend on the branch order: with rare items first they are empty at the long lengths, in name order they only shrink."""
    e, found = _lowest(long, grid, order)
    r = _at_shares(found.select(F.size("ranks").alias("k"), "support", "p_support"), grid, e.n)
    return r.groupBy("share", "k").agg(F.count("*").alias("itemsets"), F.sum("support").alias("tid_entries"), F.sum(F.col("p_support") - F.col("support")).alias("diff_entries"))


def mean_sizes(long: DataFrame, grid, order: str = "support_asc") -> DataFrame:
    """share, avg_tids, avg_diffs, ratio, longest over all lengths."""
    r = list_sizes(long, grid, order).groupBy("share").agg(F.sum("itemsets").alias("n"), F.sum("tid_entries").alias("t"), F.sum("diff_entries").alias("d"), F.max("k").alias("longest"))
    return r.select("share", F.round(F.col("t") / F.col("n"), 6).alias("avg_tids"), F.round(F.col("d") / F.col("n"), 6).alias("avg_diffs"), F.round(F.col("t") / F.nullif("d", F.lit(0)), 6).alias("ratio"), "longest")


def family_growth(long: DataFrame, grid) -> DataFrame:
    """share, frequent, closed, maximal, longest. A set is closed if its best extension is rarer than it, maximal at a share if that extension is below the threshold."""
    e, found = _lowest(long, grid)
    f = found.select("ranks", "support")
    best = f.where(F.size("ranks") > 1).select(F.explode(shorter("ranks")).alias("ranks"), "support").groupBy("ranks").agg(F.max("support").alias("best"))
    r = _at_shares(f.join(best, "ranks", "left").withColumn("best", F.coalesce("best", F.lit(0))), grid, e.n)
    return r.groupBy("share").agg(F.count("*").alias("frequent"), F.count_if(F.col("best") < F.col("support")).alias("closed"), F.count_if(F.col("best") < F.col("need")).alias("maximal"), F.max(F.size("ranks")).alias("longest"))


def work_by_share(long: DataFrame, grid) -> DataFrame:
    """share, miner, layout, intersections, entries_touched: what diff lists save on dense baskets and cost on sparse ones. The rows are read once for all shares."""
    out = None
    for s, e in zip(grid, encode_grid(long, grid)):
        r = M.counters_of(e).withColumn("share", F.lit(s))
        out = r if out is None else out.unionByName(r)
    return out


#: p is the support without the set's most frequent item (of equal supports the last name): its prefix when rare items come first
RARE_FIRST = """tail AS (SELECT q.s, arg_max(f1.s[1], {'c': f1.c, 'i': f1.s[1]}) AS item FROM (SELECT s, unnest(s) AS item FROM family) q JOIN f1 ON f1.s[1] = q.item GROUP BY q.s),
ordered AS (SELECT f.s, f.k, f.c, coalesce(g.c, n) AS p FROM n, family f JOIN tail USING (s) LEFT JOIN family g ON g.s = list_filter(f.s, lambda i: i <> tail.item))"""


def _sql(w: str, select: str) -> str:
    grid, levels = GRIDS[w]
    rows = ", ".join(f"('{s}', {fraction(s).numerator}, {fraction(s).denominator})" for s in grid)
    return f"{levels_sql(w, grid[-1], levels)}, n AS (SELECT count(DISTINCT tid) AS n FROM long), t AS (SELECT share, (n * num + den - 1) // den AS need FROM n, (VALUES {rows}) q(share, num, den)), ext AS (SELECT s, max(c) AS best FROM sup GROUP BY s), {RARE_FIRST} {select}"


SELECTS = {
    "root_sizes": (root_sizes, "SELECT share, count(*) AS items, sum(c)::BIGINT AS tid_entries, sum(p - c)::BIGINT AS diff_entries FROM f1, t WHERE c >= need GROUP BY share"),
    "list_sizes": (list_sizes, "SELECT share, k, count(*) AS itemsets, sum(c)::BIGINT AS tid_entries, sum(p - c)::BIGINT AS diff_entries FROM ordered, t WHERE c >= need GROUP BY share, k"),
    "mean_sizes": (mean_sizes, "SELECT share, round(sum(c) / count(*), 6) AS avg_tids, round(sum(p - c) / count(*), 6) AS avg_diffs, round(sum(c) / nullif(sum(p - c), 0), 6) AS ratio, max(k) AS longest FROM ordered, t WHERE c >= need GROUP BY share"),
    "family_growth": (family_growth, "SELECT share, count(*) AS frequent, count(*) FILTER (coalesce(best, 0) < c) AS closed, count(*) FILTER (coalesce(best, 0) < need) AS maximal, max(k) AS longest FROM family f LEFT JOIN ext ON ext.s = f.s, t WHERE c >= need GROUP BY share"),
}


def queries() -> dict:
    out = {f"grid_{name}_{w}": lambda spark, d, w=w, run=run: run(baskets(spark, d, w), GRIDS[w][0]) for w in GRIDS for name, (run, _) in SELECTS.items()}
    return out | {f"grid_work_{w}": lambda spark, d, w=w: work_by_share(baskets(spark, d, w), GRIDS[w][0]) for w in ("W1", "W6")}


def oracle_sql() -> dict[str, str]:
    return {f"grid_{name}_{w}": _sql(w, select) for w in GRIDS for name, (_, select) in SELECTS.items()}


#: experiment -> its miners
TIMED = {
    "frequent": {"diffs": lambda b, s: mine_frequent(b, s), "tids": lambda b, s: mine_frequent(b, s, "tids"), "adaptive": lambda b, s: mine_frequent(b, s, "adaptive"), "levelwise": B.levelwise_frequent, "bitvector": B.bitvector_frequent, "prefixtree": B.prefixtree_frequent},
    "closed": {"diffs": lambda b, s: mine_closed(b, s), "tids": lambda b, s: mine_closed(b, s, "tids"), "prefixtree": B.prefixtree_closed},
    "maximal": {"diffs": lambda b, s: mine_maximal(b, s), "tids": lambda b, s: mine_maximal(b, s, "tids"), "lookahead": B.lookahead_maximal, "projection": B.projection_maximal},
}


def main() -> None:
    from pyspark.sql import SparkSession

    sf = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01"
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").getOrCreate()
    for w in sys.argv[2:] or ("W1", "W4", "W6", "W9"):
        for family, miners in TIMED.items():
            for share in GRIDS[w][0]:
                for name, mine in miners.items():
                    seconds = M.elapsed(lambda: mine(baskets(spark, sf, w), share), 1)
                    print(w, family, share, name, round(seconds, 3), flush=True)
                    spark.catalog.clearCache()


if __name__ == "__main__":
    main()
