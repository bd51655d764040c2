"""Closed itemsets: the four-relation walk in class tasks or level by level, then one exact global step.

The walk emits every closed set and some sets that are not closed; each of those has a superset of equal
support among the candidates, so an anti join on containment settles the rest."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.functions.search import grow_closed
from vertimine.operators.encode import Encoded, coded, encode, frequent_pairs, weight
from vertimine.operators.frequent import TASK_ENTRIES, class_baskets, class_entries, class_lists, members_of, union_all
from vertimine.plans.lineage import cut

SIGNED = "ranks array<int>, support long, sig1 long, sig2 long"


def keep_closed(candidates: DataFrame, same: list[str]) -> DataFrame:
    """Candidates without a larger one of equal support that contains them, compared under equal ``same`` columns.

    Sets of equal transactions agree on support and signature; a clash of signatures only costs a comparison."""
    c = cut(candidates.withColumn("ranks", F.array_sort("ranks")).dropDuplicates(["ranks"]))  # both sides need them, and class tasks run once
    big = c.select(F.col("ranks").alias("big"), *[F.col(s).alias(f"big_{s}") for s in same])
    inside = (F.size("big") > F.size("ranks")) & (F.size(F.array_except("ranks", "big")) == 0)
    for s in same:
        inside = (F.col(s) == F.col(f"big_{s}")) & inside
    return c.join(big, inside, "left_anti").select("ranks", "support")


def closed_by_classes(e: Encoded, layout: str) -> DataFrame:
    """Candidates with their signatures, each first item's subtree in one task; rows of empty ranks carry counters."""
    need = e.need

    def search(pdf):
        import numpy as np
        import pandas as pd

        a = int(pdf.a.iloc[0])
        s_a, members, groups = members_of(pdf, need, layout)
        sig = groups.sign(np.arange(len(pdf)))
        mine = tuple(sorted([a, *(m[0] for m in members if m[1] == s_a)]))  # partners in every transaction of a
        rows, count = [(list(mine), s_a, *sig)], Counter()
        emit = lambda r, s, g: rows.append((list(r), s, *g))
        grow_closed(mine, [m for m in members if m[1] < s_a], sig, need, layout, emit, count, groups)
        rows.append(([], count["intersections"], count["touched"], 0))
        return pd.DataFrame(rows, columns=["ranks", "support", "sig1", "sig2"])

    return class_baskets(e, every=True).groupBy("a").applyInPandas(search, SIGNED)


def closed_by_levels(e: Encoded, layout: str) -> DataFrame:
    """(ranks, support, sig) candidates from one plan a level; lists never leave their blocks. Forms: all tids, or all diffs.

    Members of a class are in order of support, so of a pair (x, y) either y is in every transaction of x
    (x absorbs y, and y's own branch goes if supports are equal) or the pair opens a child.
    sig is the exclusive or of a hash of each tid: equal for equal transactions, and for diffs that of the parent combined with that of the lost."""
    tids = layout == "tids"
    fold = lambda t: F.aggregate(t, F.lit(0).cast("long"), lambda a, x: a.bitwiseXOR(F.xxhash64("block", x)))
    zero = F.lit(0).cast("long")
    signed = lambda lost, whole: F.coalesce(lost, zero) if tids else whole.bitwiseXOR(F.coalesce(lost, zero))
    held = coded(e)
    root = e.table().select(F.col("rank").alias("a"), "support").join(held.select(F.explode("items").alias("a"), F.xxhash64("block", "code").alias("h")).groupBy("a").agg(F.bit_xor("h").alias("sig")), "a")
    pairs = cut(e.with_support(frequent_pairs(e), "a", "sa"))
    with_all = pairs.where("support = sa").groupBy("a").agg(F.collect_list("b").alias("grown"))
    nodes = cut(root.join(with_all, "a", "left").select(F.array("a").alias("path"), F.concat(F.array("a"), F.coalesce("grown", F.array().cast("array<int>"))).alias("ranks"), "support", "sig"))
    lists = cut(class_lists(e, "tids" if tids else "diffs", held).join(pairs.where("support < sa").select("a", "b"), ["a", "b"], "left_semi").select(F.array("a").alias("path"), F.col("b").alias("item"), "block", "tids"))
    lost = lists.groupBy("path", "item").agg(F.bit_xor(fold("tids")).alias("lost"))
    above = nodes.select("path", F.col("sig").alias("whole"))
    meta = cut(pairs.where("support < sa").select(F.array("a").alias("path"), F.col("b").alias("item"), "support").join(lost, ["path", "item"], "left").join(above, "path").select("path", "item", "support", signed(F.col("lost"), F.col("whole")).alias("sig")))
    out = [nodes.select("ranks", "support", "sig")]
    while not meta.isEmpty():
        x, y = (meta.select("path", F.col("item").alias(c), F.col("support").alias(f"s{c}"), F.col("sig").alias(f"g{c}")) for c in "xy")
        cand = x.join(y.drop("gy"), "path").where("sx < sy or (sx = sy and x < y)")
        lx, ly = (lists.select("path", F.col("item").alias(c), "block", F.col("tids").alias(f"t{c}")) for c in "xy")
        both = cand.select("path", "x", "y").join(ly, ["path", "y"]).join(lx, ["path", "x", "block"], "inner" if tids else "left")
        list_ = F.array_intersect("tx", "ty") if tids else F.when(F.col("tx").isNull(), F.col("ty")).otherwise(F.array_except("ty", "tx"))
        made = cut(both.select("path", "x", "y", "block", list_.alias("tids")).where(F.size("tids") > 0))
        sizes = made.groupBy("path", "x", "y").agg(F.sum(weight("tids")).alias("n"), F.bit_xor(fold("tids")).alias("lost"))
        n = F.coalesce("n", F.lit(0))
        pair = cut(cand.join(sizes, ["path", "x", "y"], "left").withColumn("support", n if tids else F.col("sx") - n).withColumn("sig", signed(F.col("lost"), F.col("gx"))))
        gone = pair.where("support = sx and sx = sy").select("path", F.col("y").alias("item")).distinct()
        live = cut(meta.join(gone, ["path", "item"], "left_anti"))
        grown = pair.where("support = sx").groupBy("path", F.col("x").alias("item")).agg(F.collect_list("y").alias("grown"))
        down = F.concat("path", F.array("item"))
        above = nodes.select("path", "ranks")
        nodes = cut(live.join(above, "path").join(grown, ["path", "item"], "left").select(down.alias("path"), F.concat("ranks", F.array("item"), F.coalesce("grown", F.array().cast("array<int>"))).alias("ranks"), "support", "sig"))
        out.append(nodes.select("ranks", "support", "sig"))
        open_ = pair.where(F.col("support") < F.col("sx")).where(F.col("support") >= e.need)
        for c in "xy":
            open_ = open_.join(live.select("path", F.col("item").alias(c)), ["path", c], "left_semi")
        meta = cut(open_.select(F.concat("path", F.array("x")).alias("path"), F.col("y").alias("item"), "support", "sig"))
        lists = made.select(F.concat("path", F.array("x")).alias("path"), F.col("y").alias("item"), "block", "tids").join(meta.select("path", "item"), ["path", "item"], "left_semi")
    return union_all(out)


def run_closed(e: Encoded, layout: str = "diffs", counters: bool = False, physical: str = "auto") -> DataFrame:
    """(ranks, support); with ``counters`` the candidates of the class tasks and their counter rows."""
    if counters:
        return closed_by_classes(e, layout)
    if physical == "auto":  # the largest class and its own list decide, before a list moves
        physical = "class_tasks" if class_entries(e, layout) <= TASK_ENTRIES else "levels"
    if physical == "class_tasks":
        paired = frequent_pairs(e).select(F.explode(F.array("a", "b")).alias("rank"))
        lone = e.table().join(paired, "rank", "left_anti").select(F.array("rank").alias("ranks"), "support")  # without a frequent partner, so closed
        return lone.unionByName(keep_closed(closed_by_classes(e, layout).where(F.size("ranks") > 0), ["support", "sig1", "sig2"]))
    return keep_closed(closed_by_levels(e, layout), ["support", "sig"])


def mine_closed(long: DataFrame, minsup, layout: str = "diffs", order: str = "support_asc", physical: str = "auto", names: bool = False) -> DataFrame:
    """itemset, k, support of all closed frequent itemsets. physical: class_tasks, levels, auto."""
    e = encode(long, minsup, order)
    return e.decode(run_closed(e, layout, physical=physical), names=names)
