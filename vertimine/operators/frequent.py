"""All frequent itemsets from vertical lists: classes in tasks, or levels of blocks, or plain rows.

Results are (ranks, support, p_support): ranks in branch order, p_support that of the set without its
last rank, so the length of its diff list is p_support - support."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.functions.lists import DIFFS, TIDS, Groups
from vertimine.functions.search import grow_frequent
from vertimine.operators.encode import Encoded, choose_root_layout, coded, coded_lists, encode, frequent_pairs, members, paired_baskets, weight
from vertimine.plans.lineage import cut

RESULT = "ranks array<int>, support long, p_support long"
TASK_ENTRIES = 50_000_000
PAIR_BYTES = 64 << 20


def single(e: Encoded) -> DataFrame:
    return e.table().select(F.array("rank").alias("ranks"), "support", F.lit(e.n).cast("long").alias("p_support"))


def class_entries(e: Encoded, layout: str) -> int:
    """List entries of the largest first-item class, its own list among them, at most: pair supports bound them, and so does the number of different baskets that hold the item."""
    if layout not in e.entries:
        own = paired_baskets(e).select(F.explode("items").alias("a")).groupBy("a").agg(F.count("*").alias("groups"))
        sized = e.with_support(frequent_pairs(e), "a", "sa").join(own, "a")
        s, sa = F.col("support"), F.col("sa")
        size = s if layout == "tids" else sa - s if layout in ("diffs", "rootdiff") else F.least(s, sa - s)
        e.entries[layout] = sized.groupBy("a").agg((F.sum(F.least(size, "groups")) + F.max("groups")).alias("n")).agg(F.max("n")).first()[0] or 0
    return e.entries[layout]


def class_lists(e: Encoded, layout: str, held: DataFrame | None = None) -> DataFrame:
    """(a, b, support, block, tids): lists of codes of the members b of each class a; an absent row is an empty list. Only frequent pairs are combined."""
    f2 = frequent_pairs(e)
    if e.size ** 2 * 24 <= PAIR_BYTES:  # pairs are n(n-1)/2 rows at most
        f2 = F.broadcast(f2)
    held = coded(e) if held is None else held
    v = coded_lists(held)
    if layout == "rootdiff":
        universe = held.groupBy("block").agg(F.array_sort(F.collect_list("code")).alias("all"))
        grid = universe.crossJoin(F.broadcast(e.table().select(F.col("rank").alias("item"))))  # one row for each block and frequent item
        d = grid.join(v, ["item", "block"], "left").select("item", "block", F.when(F.col("tids").isNull(), F.col("all")).otherwise(F.array_except("all", "tids")).alias("tids"))
        x, y = d.select(F.col("item").alias("a"), "block", F.col("tids").alias("dx")), d.select(F.col("item").alias("b"), "block", F.col("tids").alias("dy"))
        return f2.join(y, "b").join(x, ["a", "block"]).select("a", "b", "support", "block", F.array_except("dy", "dx").alias("tids"))
    x, y = v.select(F.col("item").alias("a"), "block", F.col("tids").alias("tx")), v.select(F.col("item").alias("b"), "block", F.col("tids").alias("ty"))
    met = f2.join(x, "a").join(y, ["b", "block"], "left").withColumn("ty", F.coalesce("ty", F.array().cast("array<bigint>")))
    return met.select("a", "b", "support", "block", (F.array_intersect if layout == "tids" else F.array_except)("tx", "ty").alias("tids"))


def class_baskets(e: Encoded, every: bool = False) -> DataFrame:
    """(a, rest, n, h1, h2): what follows an item in the baskets that hold it, equal ones united. Of items with a frequent partner after them; with ``every``, before them too."""
    f2 = frequent_pairs(e)
    keys = (f2.select(F.explode(F.array("a", "b")).alias("a")) if every else f2.select("a")).distinct()
    held = paired_baskets(e).select("n", "h1", "h2", "items", F.posexplode("items").alias("k", "a")).join(keys, "a", "left_semi")
    rest = held.select("a", F.slice("items", F.col("k") + 2, F.size("items")).alias("rest"), "n", "h1", "h2")
    return rest.groupBy("a", "rest").agg(F.sum("n").alias("n"), F.bit_xor("h1").alias("h1"), F.bit_xor("h2").alias("h2"))


def members_of(pdf, need: int, layout: str) -> tuple[int, list[tuple], Groups]:
    """Support of a class's item, its frequent members in rank order with their lists of groups, and the groups."""
    import numpy as np

    groups = Groups(pdf.n, pdf.h1, pdf.h2)
    support = int(groups.n.sum())
    items = np.concatenate([np.asarray(r, np.int64) for r in pdf.rest])
    at = np.repeat(np.arange(len(pdf)), [len(r) for r in pdf.rest])
    order = np.argsort(items, kind="stable")
    items, at = items[order], at[order]
    start = np.flatnonzero(np.diff(items, prepend=-1))
    out = []
    for b, t in zip(items[start].tolist(), np.split(at, start[1:])):
        s = groups.size(t)
        if s < need:
            continue
        diff = layout != "tids" if not layout.startswith("diff_from_") else int(layout.rsplit("_", 1)[-1]) <= 2
        if diff and (layout != "adaptive" or support <= 2 * s):
            lost = np.ones(len(pdf), bool)
            lost[t] = False
            out.append((b, s, DIFFS, np.flatnonzero(lost)))
        else:
            out.append((b, s, TIDS, t))
    return support, out, groups


def frequent_by_classes(e: Encoded, layout: str, max_k: int | None) -> DataFrame:
    """Each first item's subtree in one task; the rows of empty ranks carry counters (intersections, entries touched)."""
    need = e.need

    def search(pdf):
        import pandas as pd

        a = int(pdf.a.iloc[0])
        rows, count = [], Counter()
        support, own, groups = members_of(pdf, need, layout)
        grow_frequent((a,), support, own, need, layout, max_k, lambda r, s, p: rows.append((list(r), s, p)), count, groups.size)
        rows.append(([], count["intersections"], count["touched"]))
        return pd.DataFrame(rows, columns=["ranks", "support", "p_support"])

    if max_k == 1:
        return single(e)
    return single(e).unionByName(class_baskets(e).groupBy("a").applyInPandas(search, RESULT))


def frequent_by_levels(e: Encoded, layout: str, max_k: int | None) -> DataFrame:
    """One plan for each level; lists stay in their blocks and only counts leave them. Forms: all tids, or all diffs."""
    tids = layout == "tids"
    lists = cut(class_lists(e, "tids" if tids else "rootdiff" if layout == "rootdiff" else "diffs").select(F.array("a").alias("prefix"), F.col("b").alias("item"), "block", "tids"))
    meta = cut(e.with_support(frequent_pairs(e), "a", "p_support").select(F.array("a").alias("prefix"), F.col("b").alias("item"), "support", "p_support"))
    out, k = [single(e)], 2
    while not meta.isEmpty() and (max_k is None or k <= max_k):
        out.append(meta.select(F.concat("prefix", F.array("item")).alias("ranks"), "support", "p_support"))
        x, y = (meta.select("prefix", F.col("item").alias(c), F.col("support").alias(f"s{c}")) for c in "xy")
        cand = x.join(y, "prefix").where("x < y")
        ly, lx = lists.select("prefix", F.col("item").alias("y"), "block", F.col("tids").alias("ty")), lists.select("prefix", F.col("item").alias("x"), "block", F.col("tids").alias("tx"))
        joined = cand.join(ly, ["prefix", "y"]).join(lx, ["prefix", "x", "block"], "inner" if tids else "left")
        made = joined.select("prefix", "x", "y", "block", F.array_intersect("tx", "ty").alias("t") if tids else F.when(F.col("tx").isNull(), F.col("ty")).otherwise(F.array_except("ty", "tx")).alias("t")).where(F.size("t") > 0)
        made = cut(made)
        sizes = made.groupBy("prefix", "x", "y").agg(F.sum(weight("t")).alias("n"))
        n = F.coalesce("n", F.lit(0))  # no row at all: an empty list, and the best of diffs
        meta = cut(cand.join(sizes, ["prefix", "x", "y"], "left").select(F.concat("prefix", F.array("x")).alias("prefix"), F.col("y").alias("item"), (n if tids else F.col("sx") - n).alias("support"), F.col("sx").alias("p_support")).where(F.col("support") >= e.need))
        lists = made.select(F.concat("prefix", F.array("x")).alias("prefix"), F.col("y").alias("item"), "block", F.col("t").alias("tids")).join(meta.select("prefix", "item"), ["prefix", "item"], "left_semi")
        k += 1
    return union_all(out)


def frequent_by_rows(e: Encoded, max_k: int | None) -> DataFrame:
    """Diff lists as rows (prefix, item, tid): differences are anti joins and no list is ever an array."""
    t = e.rows.select("item", "tid")
    f2 = frequent_pairs(e)
    lost = f2.select("a", "b").join(t.withColumnRenamed("item", "a"), "a").join(t.withColumnRenamed("item", "b"), ["b", "tid"], "left_anti")
    rows = cut(lost.select(F.array("a").alias("prefix"), F.col("b").alias("item"), "tid"))
    meta = cut(e.with_support(f2, "a", "p_support").select(F.array("a").alias("prefix"), F.col("b").alias("item"), "support", "p_support"))
    out, k = [single(e)], 2
    while not meta.isEmpty() and (max_k is None or k <= max_k):
        out.append(meta.select(F.concat("prefix", F.array("item")).alias("ranks"), "support", "p_support"))
        x, y = (meta.select("prefix", F.col("item").alias(c), F.col("support").alias(f"s{c}")) for c in "xy")
        cand = x.join(y, "prefix").where("x < y")
        made = cut(cand.select("prefix", "x", "y").join(rows.withColumnRenamed("item", "y"), ["prefix", "y"]).join(rows.withColumnRenamed("item", "x"), ["prefix", "x", "tid"], "left_anti"))
        sizes = made.groupBy("prefix", "x", "y").agg(F.count("*").alias("n"))
        meta = cut(cand.join(sizes, ["prefix", "x", "y"], "left").select(F.concat("prefix", F.array("x")).alias("prefix"), F.col("y").alias("item"), (F.col("sx") - F.coalesce("n", F.lit(0))).alias("support"), F.col("sx").alias("p_support")).where(F.col("support") >= e.need))
        rows = made.select(F.concat("prefix", F.array("x")).alias("prefix"), F.col("y").alias("item"), "tid").join(meta.select("prefix", "item"), ["prefix", "item"], "left_semi")
        k += 1
    return union_all(out)


def union_all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def run_frequent(e: Encoded, layout: str = "diffs", max_k: int | None = None, physical: str = "auto", counters: bool = False) -> DataFrame:
    if layout == "auto":
        layout = "rootdiff" if choose_root_layout(e) == "diffs" else "adaptive"
    if physical == "auto":  # the largest class decides, from supports, before a list moves
        physical = "class_tasks" if class_entries(e, layout) <= TASK_ENTRIES else "levels"
    if physical == "class_tasks":
        out = frequent_by_classes(e, layout, max_k)
        return out if counters else out.where(F.size("ranks") > 0)
    return frequent_by_levels(e, layout, max_k) if physical == "levels" else frequent_by_rows(e, max_k)


def mine_frequent(long: DataFrame, minsup, layout: str = "diffs", order: str = "support_asc", max_k: int | None = None, physical: str = "auto", names: bool = False) -> DataFrame:
    """itemset, k, support of all frequent itemsets (and items, an array, with ``names``).

    layout: tids, diffs, rootdiff, adaptive, diff_from_K, auto. physical: class_tasks, levels, rows, auto."""
    e = encode(long, minsup, order)
    return e.decode(run_frequent(e, layout, max_k, physical), names=names)


def expand_class(long: DataFrame, minsup, prefix: list[str]) -> DataFrame:
    """Members and supports of one class: the items that follow the prefix (in name order) and how often each extends it."""
    held = members(long).where(F.col("item").isin(prefix)).groupBy("tid").agg(F.count("*").alias("n")).where(F.col("n") == len(prefix)).select("tid")
    long = members(long)
    need = encode(long, minsup, "lex").need
    return long.join(held, "tid", "left_semi").where(F.col("item") > max(prefix)).groupBy("item").agg(F.count("*").alias("support")).withColumn("frequent", F.col("support") >= need)
