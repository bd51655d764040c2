"""Maximal itemsets: backtracking in class tasks with progressive focusing, then a global antichain filter.

Classes are dealt in waves; a wave starts from a snapshot of what earlier waves found, which only prunes.
A class too large for a task goes level by level over closed sets instead, of which the maximal ones are the largest."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.functions import search
from vertimine.operators.closed import closed_by_levels
from vertimine.operators.encode import Encoded, encode, frequent_pairs
from vertimine.operators.frequent import TASK_ENTRIES, class_baskets, class_entries, members_of
from vertimine.plans.lineage import cut

FOUND = "ranks array<int>, support long, p_support long"
SNAPSHOT = 100_000


def antichain(candidates: DataFrame) -> DataFrame:
    """Sets that no other candidate contains; compared only under their rarest item."""
    c = cut(candidates.dropDuplicates(["ranks"]))  # both sides need them, and class tasks run once
    wide = c.select(F.col("ranks").alias("big"), F.explode("ranks").alias("under"))
    return c.withColumn("rarest", F.array_min("ranks")).join(wide, (F.col("rarest") == F.col("under")) & (F.size("big") > F.size("ranks")) & (F.size(F.array_except("ranks", "big")) == 0), "left_anti").drop("rarest")


def _search(need: int, layout: str, focus: bool, prune: bool, snapshot):
    def go(pdf):
        import pandas as pd

        a = int(pdf.a.iloc[0])
        _, own, groups = members_of(pdf, need, layout)
        members = sorted(own, key=lambda m: (m[1], m[0]))
        search.SUPPORTS.clear()
        before = [k for k in snapshot.value if a in k]
        near, count = list(before), Counter()
        search.grow_maximal((a,), members, need, layout, near, focus, prune, count, size=groups.size)
        rows = [(sorted(k), search.SUPPORTS[k], 0) for k in near[len(before):]]
        rows.append(([], count["intersections"], count["touched"]))
        rows.append(([], count["superset_checks"], -1 - count["branches_pruned"]))
        return pd.DataFrame(rows, columns=["ranks", "support", "p_support"])

    return go


def run_maximal(e: Encoded, layout: str = "diffs", focus: bool = True, prune: bool = True, waves: int = 1, counters: bool = False, physical: str = "auto") -> DataFrame:
    """Rows of empty ranks carry counters: (intersections, entries touched) and (superset checks, -1 - branches pruned)."""
    if physical == "auto" and not counters:
        physical = "class_tasks" if class_entries(e, layout) <= TASK_ENTRIES else "levels"
    if physical == "levels":
        return antichain(closed_by_levels(e, layout).select(F.array_sort("ranks").alias("ranks"), "support"))
    out, known = None, []
    for w in range(waves):
        snapshot = e.spark.sparkContext.broadcast([frozenset(x) for x in known])
        mine = class_baskets(e).where(F.pmod("a", F.lit(waves)) == w).groupBy("a").applyInPandas(_search(e.need, layout, focus, prune, snapshot), FOUND)
        if waves > 1:
            mine = mine.persist()
            if len(known) < SNAPSHOT:
                known += [r.ranks for r in mine.where(F.size("ranks") > 0).limit(SNAPSHOT).collect()]
        out = mine if out is None else out.unionByName(mine)
    if counters:
        return out
    paired = frequent_pairs(e).select(F.explode(F.array("a", "b")).alias("rank"))
    lone = e.table().join(paired, "rank", "left_anti").select(F.array("rank").alias("ranks"), "support")  # without a frequent partner, so maximal
    return lone.unionByName(antichain(out.where(F.size("ranks") > 0).select("ranks", "support")))


def mine_maximal(long: DataFrame, minsup, layout: str = "diffs", order: str = "class_size", focus: bool = True, prune: bool = True, waves: int = 1, physical: str = "auto", names: bool = False) -> DataFrame:
    """itemset, k, support of all maximal frequent itemsets. physical: class_tasks, levels, auto."""
    e = encode(long, minsup, order)
    return e.decode(run_maximal(e, layout, focus, prune, waves, physical=physical), names=names)
