"""Cost measures. List sizes follow from supports: a tid list has support entries, a diff list p_support - support."""

from __future__ import annotations

import time
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from vertimine.functions import codec
from vertimine.operators.closed import run_closed
from vertimine.operators.encode import encode, frequent_items, frequent_pairs, members, numbered
from vertimine.operators.frequent import class_baskets, run_frequent
from vertimine.operators.maximal import run_maximal


def lex_run(long: DataFrame, minsup) -> DataFrame:
    """(k, support, p_support) of all frequent itemsets in name order."""
    return run_frequent(encode(long, minsup, "lex"), "diffs").select(F.size("ranks").alias("k"), "support", "p_support")


def db_size(long: DataFrame, minsup) -> DataFrame:
    """Entries at the root: whole vertical table, frequent items as tid lists, as diff lists."""
    e = encode(long, minsup)
    full = e.long.count()
    return e.spark.createDataFrame([(full, e.total, e.n * e.size - e.total)], "full_entries long, tid_entries long, diff_entries long")


def avg_list_size_by_length(long: DataFrame, minsup) -> DataFrame:
    r = lex_run(long, minsup).groupBy("k").agg(F.count("*").alias("itemsets"), F.sum("support").alias("tid_entries"), F.sum(F.col("p_support") - F.col("support")).alias("diff_entries"))
    return r.select("k", "itemsets", "tid_entries", "diff_entries", F.round(F.col("tid_entries") / F.col("itemsets"), 6).alias("avg_tids"), F.round(F.col("diff_entries") / F.col("itemsets"), 6).alias("avg_diffs"))


def avg_list_size(long: DataFrame, minsup) -> DataFrame:
    r = lex_run(long, minsup).agg(F.count("*").alias("itemsets"), F.sum("support").alias("tid_entries"), F.sum(F.col("p_support") - F.col("support")).alias("diff_entries"))
    return r.select("itemsets", "tid_entries", "diff_entries", F.round(F.col("tid_entries") / F.nullif("diff_entries", F.lit(0)), 6).alias("ratio"))


def reduction_ratio(long: DataFrame, minsup) -> DataFrame:
    """Extensions by length: how many have a ratio of at least one (diffs no longer than tids), and the totals it is made of."""
    r = lex_run(long, minsup).where("k > 1")
    return r.groupBy("k").agg(F.count("*").alias("extensions"), F.count_if(F.col("p_support") <= 2 * F.col("support")).alias("beneficial"), F.sum("support").alias("tid_entries"), F.sum(F.col("p_support") - F.col("support")).alias("diff_entries"))


def pair_shrink(long: DataFrame, minsup) -> DataFrame:
    """Mean support of frequent items over that of frequent pairs."""
    e = encode(long, minsup)
    p = frequent_pairs(e).agg(F.count("*").alias("pairs"), F.sum("support").alias("pair_support"))
    return p.select(F.lit(e.size).cast("long").alias("items"), F.lit(e.total).cast("long").alias("item_support"), "pairs", F.coalesce("pair_support", F.lit(0)).alias("pair_support"))


def totals(long: DataFrame, minsup, scope: str = "items+all_pairs+frequent") -> DataFrame:
    """Entries of a whole run as tid lists and as diff lists (root in diff form): all items, all pairs even if infrequent, longer frequent sets; or 'frequent_only'."""
    e = encode(long, minsup, "lex")
    f = run_frequent(e, "diffs").select(F.size("ranks").alias("k"), "support", "p_support")
    if scope != "frequent_only":
        from vertimine.operators.encode import pairs_horizontal

        s = F.array(*[F.lit(x).cast("long") for x in e.supports])
        grid = e.spark.range(len(e.items)).select(F.col("id").cast("int").alias("a")).crossJoin(e.spark.range(len(e.items)).select(F.col("id").cast("int").alias("b"))).where("a < b")  # n(n-1)/2 rows of frequent items
        pairs = grid.join(pairs_horizontal(e), ["a", "b"], "left").select(F.lit(2).alias("k"), F.coalesce("support", F.lit(0)).alias("support"), F.get(s, F.col("a")).alias("p_support"))
        f = f.where("k <> 2").unionByName(pairs)
    return f.agg(F.sum("support").alias("tid_entries"), F.sum(F.col("p_support") - F.col("support")).alias("diff_entries"))


def family_sizes(long: DataFrame, minsup) -> DataFrame:
    e = encode(long, minsup)
    part = lambda df, name: df.agg(F.lit(name).alias("family"), F.count("*").alias("n"), F.max(F.size("ranks")).alias("longest"))
    return part(run_frequent(e), "frequent").unionByName(part(run_closed(e), "closed")).unionByName(part(run_maximal(e), "maximal"))


def longest(long: DataFrame, minsup) -> DataFrame:
    return run_maximal(encode(long, minsup)).agg(F.max(F.size("ranks")).alias("longest"))


def dataset_profile(long: DataFrame) -> DataFrame:
    r = long.agg(F.count_distinct("item").alias("items"), F.count_distinct("tid").alias("records"), F.count("*").alias("entries"))
    return r.select("items", "records", "entries", F.round(F.col("entries") / F.col("records"), 6).alias("mean_length"), F.round(F.col("entries") / F.col("records") / F.col("items"), 6).alias("density"))


def crossover_level(long: DataFrame, minsup) -> DataFrame:
    """First length at which diff lists are shorter on average."""
    return avg_list_size_by_length(long, minsup).where("diff_entries < tid_entries").agg(F.min("k").alias("level"))


def codec_bits(long: DataFrame, minsup) -> DataFrame:
    """Bits of each frequent item's vector as run groups, as run lengths (two words a run of ones), and as 32-bit tids; tids are numbered densely in their order."""
    e = encode(long, minsup)
    small = numbered(e.long.select("tid").distinct())
    n = F.lit(e.n)
    w = Window.partitionBy("item").orderBy("pos")
    runs = e.rows.join(small, "tid").withColumn("gap", F.col("pos") - F.coalesce(F.lag("pos").over(w), F.lit(-1)) - 1)
    runs = runs.withColumn("run", F.sum(F.when((F.col("gap") > 0), 1).otherwise(0)).over(w)).groupBy("item", "run").agg(F.count("*").alias("ones"), F.max("gap").alias("zeros"), F.max("pos").alias("last"))
    zero = lambda z: F.when(z > 0, F.floor(z / 256) + 9).otherwise(0)  # noqa: E731  full groups, separator, count of log2(256) bits
    one = F.col("ones") + 1
    per = runs.groupBy("item").agg(F.sum(one + zero(F.col("zeros"))).alias("bits"), F.sum("ones").alias("ones"), F.count("*").alias("runs"), F.max("last").alias("last"))
    names = F.array(*[F.lit(x) for x in e.items])
    return per.select(F.get(names, F.col("item")).alias("item"), F.col("ones"), F.col("runs"), (F.col("bits") + zero(n - 1 - F.col("last"))).cast("long").alias("group_bits"), (F.col("runs") * 64).alias("run_length_bits"), (F.col("ones") * 32).alias("tid_bits"))


def codec_bounds(long: DataFrame) -> DataFrame:
    """item, support, worst, best: worst and best compression ratio against 32-bit tids at each item's share of the baskets."""
    own = frequent_items(long, 1)
    share = F.col("support") / members(long).select("tid").distinct().count()
    return own.select("item", "support", F.round(codec.worst_ratio(share), 6).alias("worst"), F.round(codec.best_ratio(share), 6).alias("best"))


def counters(long: DataFrame, minsup, order: str = "support_asc") -> DataFrame:
    """Intersections and list entries touched by each miner and layout; runs in class tasks, so for classes that fit one."""
    return counters_of(encode(long, minsup, order))


def counters_of(e) -> DataFrame:
    every = e.spark.createDataFrame([(m, y) for y in ("tids", "diffs") for m in ("frequent", "closed", "maximal")], "miner string, layout string")
    got = every.join(F.broadcast(_work(e)), ["miner", "layout"], "left").groupBy("miner", "layout")  # at most a few dozen sums
    total = lambda name: F.coalesce(F.sum(F.when(F.col("counter") == name, F.col("value"))), F.lit(0)).alias("entries_touched" if name == "touched" else name)
    return got.agg(total("intersections"), total("touched"))


def work(long: DataFrame, minsup, order: str = "support_asc") -> DataFrame:
    """(miner, layout, counter, value) of class tasks: intersections, entries touched, superset checks and those the check status saved,
    pruned branches; and the most lists a task held at once (peak_lists) with the longest combine list, over tasks the largest."""
    return _work(encode(long, minsup, order))


def _work(e) -> DataFrame:
    need = e.need

    def search(pdf):
        import numpy as np
        import pandas as pd

        from vertimine.functions import search as S
        from vertimine.operators.frequent import members_of

        a, rows = int(pdf.a.iloc[0]), []
        for layout in ("tids", "diffs"):
            s_a, own, groups = members_of(pdf, need, layout)
            for miner in ("frequent", "closed", "maximal"):
                count: Counter = Counter()
                if miner == "frequent":
                    S.grow_frequent((a,), s_a, own, need, layout, None, lambda *_: None, count, groups.size)
                elif miner == "closed":
                    S.grow_closed((a,), [m for m in own if m[1] < s_a], groups.sign(np.arange(len(pdf))), need, layout, lambda *_: None, count, groups)
                elif own:
                    S.SUPPORTS.clear()
                    S.grow_maximal((a,), sorted(own, key=lambda m: (m[1], m[0])), need, layout, [], True, True, count, size=groups.size)
                rows += [(miner, layout, k, int(v)) for k, v in count.items() if k != "entries"]
        return pd.DataFrame(rows, columns=["miner", "layout", "counter", "value"])

    out = class_baskets(e).groupBy("a").applyInPandas(search, "miner string, layout string, counter string, value long")
    largest = F.col("counter").isin("peak_lists", "longest_combine")
    return out.groupBy("miner", "layout", "counter").agg(F.sum("value").alias("s"), F.max("value").alias("m")).select("miner", "layout", "counter", F.when(largest, F.col("m")).otherwise(F.col("s")).alias("value"))


def initialization_cost(long: DataFrame, minsup) -> DataFrame:
    """Bytes read to get frequent pairs by intersecting all lists and by one pass over baskets; intersections a pair filter saves."""
    e = encode(long, minsup)
    n, total = e.size, e.total
    pairs = frequent_pairs(e).count()
    return e.spark.createDataFrame([(4 * total * max(0, n - 1), 4 * total, n * (n - 1) // 2, pairs, n * (n - 1) // 2 - pairs)], "intersection_bytes long, horizontal_bytes long, all_pairs long, frequent_pairs long, intersections_avoided long")


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Itemsets in one result only, and supports that differ."""
    j = a.select("itemset", F.col("support").alias("sa")).join(b.select("itemset", F.col("support").alias("sb")), "itemset", "full_outer")
    return j.agg(F.count_if(F.col("sb").isNull()).alias("only_first"), F.count_if(F.col("sa").isNull()).alias("only_second"), F.count_if(F.col("sa") != F.col("sb")).alias("support_differs"))


def elapsed(make, runs: int = 3) -> float:
    """Median seconds of whole runs, conversion and output included, after one warm-up."""
    took = []
    for k in range(runs + 1):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        if k:
            took.append(time.perf_counter() - began)
    return sorted(took)[len(took) // 2]


