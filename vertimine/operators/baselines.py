"""Baseline miners the diff-list miners are compared with. All return itemset, k, support."""

from __future__ import annotations

from collections import Counter
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, LongType

from vertimine.functions import codec as codecs
from vertimine.functions.lists import TIDS
from vertimine.functions.search import grow_frequent
from vertimine.operators.closed import keep_closed
from vertimine.operators.encode import Encoded, baskets, encode, frequent_pairs, members
from vertimine.operators.families import support_of
from vertimine.operators.frequent import single
from vertimine.operators.maximal import antichain
from vertimine.plans.lineage import cut
from vertimine.plans.workloads import fraction

CHUNK = 4096  # candidates that meet a bucket's vectors in one row
PART_ROWS = 2_000_000  # (tid, item) rows of a partition that one task mines


def horizontal(e: Encoded) -> DataFrame:
    """(tid, items): baskets of ranks."""
    return e.rows.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


def count_candidates(e: Encoded, candidates: DataFrame) -> DataFrame:
    """(ranks, support): one pass over the different baskets; a basket meets a candidate under the candidate's rarest item."""
    held = baskets(e).select("items", "n", F.explode("items").alias("first"))
    c = candidates.select("ranks", F.get("ranks", F.lit(0)).alias("first"))
    return held.join(c, "first").where(F.size(F.array_except("ranks", "items")) == 0).groupBy("ranks").agg(F.sum("n").alias("support"))


def candidates_from(level: DataFrame, k: int) -> DataFrame:
    """Joins of k-sets that share k-1 ranks, all of whose k-subsets are frequent."""
    x = level.select(F.slice("ranks", 1, k - 1).alias("p"), F.get("ranks", F.lit(k - 1)).alias("x"))
    made = x.join(x.withColumnRenamed("x", "y"), "p").where("x < y").select(F.concat("p", F.array("x", "y")).alias("ranks"))
    parts = made.select("ranks", F.explode(F.transform(F.sequence(F.lit(0), F.lit(k)), lambda i: F.filter("ranks", lambda v, j: j != i))).alias("s"))
    return parts.join(level.select(F.col("ranks").alias("s")), "s", "left_semi").groupBy("ranks").agg(F.count("*").alias("n")).where(F.col("n") == k + 1).select("ranks")


def run_levelwise(e: Encoded, max_k: int | None = None) -> tuple[DataFrame, Counter]:
    level, out, k = cut(single(e).select("ranks", "support")), [], 1
    count: Counter = Counter()
    while not level.isEmpty():
        out.append(level)
        count["passes"] += 1
        if max_k and k >= max_k:
            break
        cand = cut(candidates_from(level, k))
        count["candidates"] += cand.count()
        level = cut(count_candidates(e, cand).where(F.col("support") >= e.need))
        k += 1
    return _all(e, out), count


def _all(e: Encoded, parts: list[DataFrame]) -> DataFrame:
    out = parts[0] if parts else single(e).select("ranks", "support")
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def levelwise_frequent(long: DataFrame, minsup, max_k: int | None = None) -> DataFrame:
    """Breadth-first generate and count on baskets."""
    e = encode(long, minsup)
    return e.decode(run_levelwise(e, max_k)[0])


def bitvector_frequent(long: DataFrame, minsup, max_k: int | None = None, codec: str = "raw") -> DataFrame:
    """Vertical bit vectors by bucket of transactions. codec raw: intersected with bitmap aggregates;
    rungroup: kept in run-group code and only decoded where candidates meet."""
    e = encode(long, minsup)
    dense = e.rows.select("item", F.bitmap_bucket_number("tid").alias("bucket"), F.bitmap_bit_position("tid").alias("bit"))
    maps = dense.groupBy("item", "bucket").agg(F.bitmap_construct_agg("bit").alias("bits"))
    maps = cut(maps if codec == "raw" else maps.select("item", "bucket", _packed("bits").alias("bits")))
    level, out, k = cut(single(e).select("ranks", "support")), [], 1
    while not level.isEmpty():
        out.append(level)
        if max_k and k >= max_k:
            break
        k += 1
        cand = candidates_from(level, k - 1)
        if codec == "raw":
            met = cand.select("ranks", F.explode("ranks").alias("item")).join(maps, "item").groupBy("ranks", "bucket")
            met = met.agg(F.bitmap_count(F.bitmap_and_agg("bits")).alias("c"), F.count("*").alias("n"))
        else:  # a bucket's codes meet the candidates in one row, so each is sent and decoded once a level for CHUNK candidates
            cand = cut(cand)
            parts = cand.withColumn("part", F.pmod(F.xxhash64("ranks"), F.lit(max(1, -(-cand.count() // CHUNK))))).groupBy("part").agg(F.collect_list("ranks").alias("sets"))
            own = maps.groupBy("bucket").agg(F.collect_list("item").alias("held"), F.collect_list("bits").alias("codes"))
            counted = own.crossJoin(F.broadcast(parts)).select("sets", _ones_in_common("held", "codes", "sets").alias("c"))
            met = counted.select(F.explode(F.arrays_zip("sets", "c")).alias("z")).select("z.sets", "z.c").withColumnRenamed("sets", "ranks").withColumn("n", F.lit(k))
        level = cut(met.where(F.col("n") == k).groupBy("ranks").agg(F.sum("c").alias("support")).where(F.col("support") >= e.need))  # a bucket that an item misses is empty
    return e.decode(_all(e, out))


@F.pandas_udf(BinaryType())
def _packed(bits: pd.Series) -> pd.Series:
    return bits.map(lambda b: codecs.pack(np.unpackbits(np.frombuffer(b, np.uint8), bitorder="little")))


@F.pandas_udf(ArrayType(LongType()))
def _ones_in_common(held: pd.Series, codes: pd.Series, sets: pd.Series) -> pd.Series:
    """Of each set of items, the ones that its vectors have in common; an item without a vector has none."""
    def one(items, own, asked):
        vectors = {int(i): codecs.unpack(bytes(c)) for i, c in zip(items, own)}
        return [int(np.logical_and.reduce([vectors[i] for i in s]).sum()) if all(i in vectors for i in s) else 0 for s in (list(map(int, x)) for x in asked)]

    return pd.Series([one(*row) for row in zip(held, codes, sets)])


def prefixtree_frequent(long: DataFrame, minsup) -> DataFrame:
    """Prefix-tree growth as Spark ships it."""
    from pyspark.ml.fpm import FPGrowth

    e = encode(long, minsup)
    found = FPGrowth(itemsCol="items", minSupport=max(0.0, (e.need - 0.5) / max(1, e.n))).fit(members(long).groupBy("tid").agg(F.collect_set("item").alias("items"))).freqItemsets
    return found.select(F.array_join(F.array_sort("items"), "|").alias("itemset"), F.size("items").alias("k"), F.col("freq").alias("support"))


def conditional_baskets(e: Encoded) -> DataFrame:
    """(first, rest, n): what follows each item in the baskets that hold it, equal ones counted before they meet in a task."""
    held = horizontal(e).select(F.posexplode("items").alias("p", "first"), "items").select("first", F.slice("items", F.col("p") + 2, F.size("items")).alias("rest"))
    return held.groupBy("first", "rest").agg(F.count("*").alias("n"))


class Tree:
    """Prefix tree of weighted baskets, the most frequent items (the highest ranks) at its root."""

    def __init__(self, baskets):
        self.item, self.parent, self.n, self.at = [None], [0], [0], {}
        self.places: dict[int, list[int]] = {}
        for items, n in baskets:
            node = 0
            for i in sorted(items, reverse=True):
                below = self.at.get((node, i))
                if below is None:
                    below = self.at[node, i] = len(self.item)
                    self.item.append(i)
                    self.parent.append(node)
                    self.n.append(0)
                    self.places.setdefault(i, []).append(below)
                self.n[below] += n
                node = below

    def support(self) -> dict[int, int]:
        return {i: sum(self.n[p] for p in own) for i, own in self.places.items()}

    def before(self, i: int, keep: set):
        """The kept items above each place of i, with its weight."""
        for p in self.places[i]:
            up, node = [], self.parent[p]
            while node:
                if self.item[node] in keep:
                    up.append(self.item[node])
                node = self.parent[node]
            yield up, self.n[p]


def grow_closed_on_tree(head: frozenset, support: int, tree: Tree, need: int, found: dict[int, list[frozenset]]) -> None:
    """Candidates for closed sets below a head, by support. Items in every basket of the tree join the head at once; a head inside a set
    of equal support that was found before has no closed set of its own in its branch."""
    count = tree.support()
    head = head | {i for i, c in count.items() if c == support}
    if any(head <= f for f in found.get(support, ())):
        return
    found.setdefault(support, []).append(head)
    open_ = sorted((i for i, c in count.items() if need <= c < support))
    for k, i in enumerate(open_):
        grow_closed_on_tree(head | {i}, count[i], Tree(tree.before(i, set(open_[k + 1:]))), need, found)


def prefixtree_closed(long: DataFrame, minsup) -> DataFrame:
    """Closed sets by search on prefix trees: one tree for each first item's conditional baskets, then one exact global step."""
    e = encode(long, minsup)
    supports, need = e.supports, e.need

    def search(pdf):
        first = int(pdf["first"].iloc[0])
        found: dict[int, list[frozenset]] = {}
        grow_closed_on_tree(frozenset([first]), supports[first], Tree(zip(pdf.rest, pdf.n.tolist())), need, found)
        return pd.DataFrame([(sorted(map(int, f)), c) for c, own in found.items() for f in own], columns=["ranks", "support"])

    return e.decode(keep_closed(conditional_baskets(e).groupBy("first").applyInPandas(search, "ranks array<int>, support long"), ["support"]))


def levelwise_closed(long: DataFrame, minsup) -> DataFrame:
    """Level-wise generators (no subset of equal support), closed by intersecting their baskets."""
    e = encode(long, minsup)
    level, _ = run_levelwise(e)
    level = cut(level)
    parts = level.where(F.size("ranks") > 1).select("ranks", "support", F.explode(F.transform(F.sequence(F.lit(0), F.size("ranks") - 1), lambda i: F.filter("ranks", lambda v, j: j != i))).alias("s"))
    smaller = level.select(F.col("ranks").alias("s"), F.col("support").alias("ss"))
    redundant = parts.join(smaller, "s").where("support = ss").select("ranks").distinct()
    generators = level.join(redundant, "ranks", "left_anti")
    held = baskets(e).select("items", F.col("n").alias("w"), F.explode("items").alias("first"))
    g = generators.select("ranks", "support", F.get("ranks", F.lit(0)).alias("first"))
    inside = held.join(g, "first").where(F.size(F.array_except("ranks", "items")) == 0).select("ranks", "support", "w", F.explode("items").alias("i"))
    closed = inside.groupBy("ranks", "support", "i").agg(F.sum("w").alias("n")).where("n = support").groupBy("ranks", "support").agg(F.array_sort(F.collect_list("i")).alias("c"))
    return e.decode(closed.select(F.col("c").alias("ranks"), "support").distinct())


def lookahead_maximal(long: DataFrame, minsup, counters: Counter | None = None) -> DataFrame:
    """Breadth-first nodes (head, tail): one scan counts head+tail whole and each extension; a frequent whole ends the node.

    Before a node is scanned, its whole is bounded from below: adding an item to a longer head loses no more than it lost at the parent, so
    support(head + tail) >= support(head) - sum of the parent's losses over the tail. If that reaches the threshold, the whole is frequent
    without a scan; the supports of such sets are counted together at the end. counters: passes, nodes, bounded."""
    e = encode(long, minsup)
    n = len(e.items)
    baskets = cut(horizontal(e))
    kind = "head array<int>, tail array<int>, s long, low long"
    nodes = e.spark.createDataFrame([([i], list(range(i + 1, n)), s, -1) for i, s in enumerate(e.supports)], kind)
    found, proved = [], []
    while not nodes.isEmpty():
        nodes = cut(nodes)
        sure = (F.size("tail") > 0) & (F.col("low") >= e.need)
        if counters is not None:
            counters["nodes"] += nodes.count()
            counters["bounded"] += nodes.where(sure).count()
            counters["passes"] += 1
        found.append(nodes.where(F.size("tail") == 0).select(F.col("head").alias("ranks"), F.col("s").alias("support")))
        proved.append(nodes.where(sure).select(F.array_sort(F.concat("head", "tail")).alias("ranks")))
        open_ = nodes.where((F.size("tail") > 0) & ~sure)
        met = baskets.select("items", F.explode("items").alias("first")).join(open_.withColumn("first", F.get("head", F.lit(0))), "first").where(F.size(F.array_except("head", "items")) == 0)
        tagged = met.select("head", "tail", "s", F.explode(F.concat(F.array_intersect("tail", "items"), F.when(F.size(F.array_except("tail", "items")) == 0, F.array(F.lit(-1))).otherwise(F.array().cast("array<int>")))).alias("i"))
        counts = cut(tagged.groupBy("head", "tail", "s", "i").agg(F.count("*").alias("c")).where(F.col("c") >= e.need))
        whole = counts.where("i = -1").select("head", "tail", F.col("c").alias("support"))
        found.append(whole.select(F.array_sort(F.concat("head", "tail")).alias("ranks"), "support"))
        open_ = open_.join(whole, ["head", "tail"], "left_anti")
        ext = counts.where("i >= 0").groupBy("head", "tail").agg(F.array_sort(F.collect_list(F.struct("c", "i"))).alias("x"))  # ascending support
        split = open_.join(ext, ["head", "tail"], "left")
        found.append(split.where("x is null").select(F.col("head").alias("ranks"), F.col("s").alias("support")))
        child = split.where("x is not null").select("head", "s", F.posexplode("x").alias("p", "e"), "x").withColumn("t", F.slice("x", F.col("p") + 2, F.size("x")))
        lost = F.aggregate("t", F.lit(0).cast("long"), lambda a, v: a + F.col("s") - v["c"])
        nodes = child.select(F.array_sort(F.concat("head", F.array("e.i"))).alias("head"), F.transform("t", lambda v: v["i"]).alias("tail"), (F.col("e.c") - lost).alias("low"), F.col("e.c").alias("s")).select("head", "tail", "s", "low")
    sets = cut(_all(e, [p.withColumn("support", F.lit(None).cast("long")) for p in proved]).unionByName(_all(e, found)).groupBy("ranks").agg(F.max("support").alias("support")))
    best = cut(antichain(sets))
    unknown = best.where("support is null").select("ranks")
    return e.decode(best.where("support is not null").unionByName(count_candidates(e, unknown)) if proved else best)


def projection_maximal(long: DataFrame, minsup) -> DataFrame:
    """Depth-first search of the lexicographic tree on projected baskets, one first item in each task."""
    e = encode(long, minsup)
    need = e.need

    def search(pdf):
        import pandas as pd

        first = int(pdf["first"].iloc[0])
        found: list[tuple[frozenset, int]] = []

        def go(head, rows):
            count = Counter()
            for r, n in rows:
                for i in r:
                    count[i] += n
            items = sorted((i for i, c in count.items() if c >= need), key=lambda i: (count[i], i))
            keep = set(items)
            whole = frozenset(head) | keep
            if any(whole <= f for f, _ in found):
                return
            if not items:
                found.append((frozenset(head), sum(n for _, n in rows)))
                return
            place = {i: k for k, i in enumerate(items)}
            rows = [([i for i in r if i in keep], n) for r, n in rows]
            for i in items:
                go((*head, i), [([j for j in r if place[j] > place[i]], n) for r, n in rows if i in r])

        go((first,), [(list(map(int, r)), int(n)) for r, n in zip(pdf.rest, pdf.n)])
        return pd.DataFrame([(sorted(f), c) for f, c in found], columns=["ranks", "support"])

    return e.decode(antichain(conditional_baskets(e).groupBy("first").applyInPandas(search, "ranks array<int>, support long")))


def two_ended_maximal(long: DataFrame, minsup) -> DataFrame:
    """Bottom-up levels and a shrinking top border: border sets are counted with each level; infrequent pairs found below split them above."""
    e = encode(long, minsup)
    low = {frozenset([r.a, r.b]) for r in frequent_pairs(e).collect()}  # at most n(n-1)/2 pairs of frequent items
    border, top, done = {frozenset(range(len(e.items)))}, {}, set()
    bad = [frozenset(p) for p in combinations(range(len(e.items)), 2) if frozenset(p) not in low]
    k = 3
    while True:
        for b in bad:  # a set over an infrequent one leaves the border for its parts without one of its items
            for s in [s for s in border if b <= s]:
                border.discard(s)
                for i in b:
                    part = s - {i}
                    if not any(part <= x for x in border):
                        border.add(part)
        border = {s for s in border if s and not any(s < x for x in border)}
        ask = [s for s in border if s not in done]
        if not ask:
            break
        done.update(ask)
        sets = e.spark.createDataFrame([(sorted(s),) for s in ask], "ranks array<int>")
        got = {frozenset(r.ranks): r.support for r in count_candidates(e, sets).where(F.col("support") >= e.need).collect()}
        top |= got
        left = [s for s in border if s not in top]
        if not left:
            break
        inside = {frozenset(c) for s in left for c in combinations(sorted(s), k)} if left else set()
        inside = {c for c in inside if not any(c <= t for t in top)}
        if not inside:
            bad = left
            continue
        counted = {frozenset(r.ranks) for r in count_candidates(e, e.spark.createDataFrame([(sorted(s),) for s in inside], "ranks array<int>")).where(F.col("support") >= e.need).collect()}
        bad = [c for c in inside if c not in counted] or [s for s in left if len(s) <= k]
        k += 1
    rows = [(sorted(s), c) for s, c in top.items()]
    return e.decode(antichain(e.spark.createDataFrame(rows, "ranks array<int>, support long")))


def random_maximal(long: DataFrame, minsup, seed: int = 1, restarts: int = 16) -> DataFrame:
    """Greedy extension in random orders: some maximal itemsets, not all; every restart takes one step in each scan."""
    import random

    e = encode(long, minsup)
    n, r = len(e.items), random.Random(seed)
    orders = [r.sample(range(n), n) for _ in range(restarts)]
    sets: list[tuple[frozenset, int]] = [(frozenset(), e.n)] * restarts
    for k in range(n):
        ask = {s | {o[k]} for (s, _), o in zip(sets, orders)}
        got = {frozenset(x.ranks): x.support for x in count_candidates(e, e.spark.createDataFrame([(sorted(s),) for s in ask], "ranks array<int>")).collect()}
        sets = [(s | {o[k]}, got[s | {o[k]}]) if got.get(s | {o[k]}, 0) >= e.need else (s, c) for (s, c), o in zip(sets, orders)]
    rows = [(sorted(s), c) for s, c in dict(sets).items() if s]
    return e.decode(e.spark.createDataFrame(rows, "ranks array<int>, support long"))


def partition_frequent(long: DataFrame, minsup, parts: int | None = None) -> DataFrame:
    """Local mining of horizontal partitions at the same share, then one exact count of all local results. Without ``parts``, partitions hold about ``PART_ROWS`` rows."""
    e = encode(long, minsup)
    parts = parts or max(4, -(-sum(e.supports) // PART_ROWS))
    share = fraction(minsup) if not isinstance(minsup, int) else fraction(f"{minsup}/{max(1, e.n)}")

    def local(pdf):
        import math

        import numpy as np
        import pandas as pd

        n = pdf.tid.nunique()
        need = max(1, math.ceil(share * n))
        lists = {i: np.sort(g.tid.to_numpy()) for i, g in pdf.groupby("item")}
        members = [(int(i), len(t), TIDS, t) for i, t in lists.items() if len(t) >= need]
        rows: list[tuple] = []
        grow_frequent((), n, members, need, "tids", None, lambda r, s, p: rows.append((list(r),)), Counter())
        return pd.DataFrame(rows, columns=["ranks"])

    empty = e.long.select("tid").distinct().join(e.rows.select("tid").distinct(), "tid", "left_anti").select("tid", F.lit(-1).alias("item"))  # baskets without frequent items count in a partition's size
    spread = e.rows.select("tid", "item").unionByName(empty).withColumn("part", F.pmod(F.xxhash64("tid"), F.lit(parts)))
    cand = spread.groupBy("part").applyInPandas(local, "ranks array<int>").where(~F.array_contains("ranks", -1)).distinct()
    return e.decode(count_candidates(e, cand).where(F.col("support") >= e.need))


def sql_vertical_frequent(long: DataFrame, minsup, max_k: int | None = None) -> DataFrame:
    """Tid-list mining as relational operators: one join, one count and one filter for each level."""
    e = encode(long, minsup, "lex")
    spark = e.spark
    rows = cut(e.rows.select("tid", "item"))
    level, out = rows.selectExpr("array(item) AS ranks", "item AS last", "tid"), [single(e).select("ranks", "support")]
    while max_k is None or len(out) < max_k:
        grown = cut(spark.sql("SELECT concat(l.ranks, array(b.item)) AS ranks, b.item AS last, l.tid FROM {level} l JOIN {rows} b ON l.tid = b.tid AND b.item > l.last", level=level, rows=rows))
        kept = spark.sql("SELECT ranks, count(*) AS support FROM {grown} GROUP BY ranks HAVING count(*) >= {need}", grown=grown, need=e.need)
        kept = cut(kept)
        if kept.isEmpty():
            break
        out.append(kept)
        level = spark.sql("SELECT g.* FROM {grown} g LEFT SEMI JOIN {kept} k ON g.ranks = k.ranks", grown=grown, kept=kept)
    return e.decode(_all(e, out))


def bruteforce_frequent(long: DataFrame, minsup, max_items: int = 16) -> DataFrame:
    """Every subset of at most ``max_items`` items by its mask: the ground truth of small cases."""
    e = encode(long, minsup)
    if len(e.items) > max_items:
        raise ValueError(f"{len(e.items)} frequent items are too many to enumerate")
    masks = e.rows.groupBy("tid").agg(F.sum(F.expr("shiftleft(1, item)")).alias("m")).groupBy("m").agg(F.count("*").alias("c"))
    every = e.spark.range(1, 1 << len(e.items)).withColumnRenamed("id", "q")
    got = every.join(F.broadcast(masks), F.expr("(m & q) = q")).groupBy("q").agg(F.sum("c").alias("support")).where(F.col("support") >= e.need)  # masks: 2**16 rows at most
    return e.decode(got.select(F.expr(f"filter(sequence(0, {max(0, len(e.items) - 1)}), i -> getbit(q, i) = 1)").alias("ranks"), "support"))


__all__ = [
    "levelwise_frequent", "bitvector_frequent", "prefixtree_frequent", "prefixtree_closed", "levelwise_closed", "lookahead_maximal", "projection_maximal", "two_ended_maximal",
    "random_maximal", "partition_frequent", "sql_vertical_frequent", "bruteforce_frequent", "support_of",
]
