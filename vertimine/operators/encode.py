"""From (tid, item) rows to ranked items: N, threshold, frequent items, and lists by block."""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from vertimine.plans.lineage import cut
from vertimine.plans.workloads import fraction

BLOCK = 1 << 20
WEIGHT = 40
LITERAL_ITEMS, BROADCAST_ITEMS = 4096, 200_000
TILE = 1024


def to_abs(minsup, n: int) -> int:
    """Share or count to an absolute threshold, exactly; supports at the threshold qualify."""
    return max(1, minsup) if isinstance(minsup, int) else max(1, math.ceil(fraction(minsup) * n))


def members(long: DataFrame) -> DataFrame:
    """Distinct (tid, item) without nulls: null tids and items are no members of a basket, and an item is in a basket once."""
    return long.where("tid is not null and item is not null").select("tid", "item").distinct()


def frequent_items(long: DataFrame, minsup) -> DataFrame:
    """(item, support) of single items at the threshold."""
    long = members(long)
    counts = long.groupBy("item").agg(F.count("*").alias("support"))
    n = long.select("tid").distinct().count()
    return counts.where(F.col("support") >= to_abs(minsup, n))


@dataclass
class Encoded:
    """Frequent items in branch order (their rank is the index) and the rows that hold them."""

    spark: SparkSession
    n: int
    need: int
    size: int  # frequent items
    total: int  # of their supports
    known: tuple[list[str], list[int]] | None  # names and supports on the driver; of many items they are only in ``written``
    written: DataFrame | None
    rows: DataFrame  # tid, item (rank), block
    long: DataFrame
    f2: DataFrame | None = field(default=None)
    held: DataFrame | None = field(default=None)
    few: DataFrame | None = field(default=None)
    entries: dict = field(default_factory=dict)

    def _known(self) -> tuple[list[str], list[int]]:
        if self.known is None:
            got = self.written.toArrow().sort_by("rank")
            self.known = got["name"].to_pylist(), got["support"].to_pylist()
        return self.known

    @property
    def items(self) -> list[str]:
        return self._known()[0]

    @property
    def supports(self) -> list[int]:
        return self._known()[1]

    def table(self) -> DataFrame:
        """(rank, support, name) of the frequent items."""
        return self.written if self.written is not None else _table(self.spark, list(range(self.size)), self.supports, self.items)

    def with_support(self, df: DataFrame, of: str, name: str) -> DataFrame:
        """``df`` and the support of the item whose rank is in column ``of``: a literal up to ``LITERAL_ITEMS`` items, else a join."""
        if self.size > LITERAL_ITEMS:
            return df.join(self.table().select(F.col("rank").alias(of), F.col("support").alias(name)), of)
        return df.withColumn(name, F.get(F.array(*[F.lit(x).cast("long") for x in self.supports]) if self.supports else F.array().cast("array<bigint>"), F.col(of)))

    def decode(self, ranked: DataFrame, *more: str, names: bool = False) -> DataFrame:
        """itemset (bar-joined names in bytewise order), k, support; with ``names`` the sorted array ``items`` too, for names that hold bars.

        Up to ``LITERAL_ITEMS`` names are a literal of the plan, more are a table that is joined."""
        if self.size > LITERAL_ITEMS:
            table = self.table().select("rank", "name")
            kept = [F.first(c).alias(c) for c in ("support", *more)]
            ranked = ranked.select("ranks", "support", *more, F.explode("ranks").alias("rank")).join(table, "rank").groupBy("ranks").agg(F.array_sort(F.collect_list("name")).alias("items"), *kept)
            items = F.col("items")
        else:
            literal = F.array(*[F.lit(x) for x in self.items]) if self.items else F.array().cast("array<string>")
            items = F.array_sort(F.transform("ranks", lambda r: F.get(literal, r)))
        return ranked.select(F.array_join(items, "|").alias("itemset"), F.size("ranks").alias("k"), F.col("support").cast("long").alias("support"), *more, *([items.alias("items")] if names else []))


ORDERS = ("support_asc", "support_desc", "lex", "class_size")


def encode(long: DataFrame, minsup, order: str = "support_asc", block: int = BLOCK) -> Encoded:
    """Up to ``LITERAL_ITEMS`` frequent items come to the driver; more are ranked in a written table and never leave the executors.
    Rows of other items are dropped by a join. Null tids and items are no members of a basket."""
    spark = long.sparkSession
    long = members(long).persist()
    n = long.select("tid").distinct().count()
    need = to_abs(minsup, n)
    counts = long.groupBy("item").agg(F.count("*").alias("support")).where(F.col("support") >= need).persist()
    found = counts.limit(LITERAL_ITEMS + 1).toArrow()
    if found.num_rows > LITERAL_ITEMS:
        return _encode_many(spark, long, n, need, counts, order, block)
    counts.unpersist()
    got = list(zip(found["item"].to_pylist(), found["support"].to_pylist()))
    key = {"support_asc": lambda r: (r[1], r[0].encode()), "support_desc": lambda r: (-r[1], r[0].encode()), "lex": lambda r: r[0].encode(), "class_size": lambda r: (r[1], r[0].encode())}[order]
    got.sort(key=key)
    out = _ranked(spark, long, n, need, got, block)
    if order == "class_size" and got:  # fewest frequent partners first, then support
        own = frequent_pairs(out).select(F.explode(F.array("a", "b")).alias("i")).groupBy("i").agg(F.count("*").alias("n")).toArrow()
        partners = dict(zip(own["i"].to_pylist(), own["n"].to_pylist()))
        order_ = sorted(range(len(got)), key=lambda k: (partners.get(k, 0), got[k][1], got[k][0].encode()))
        first, out = out, _ranked(spark, long, n, need, [got[k] for k in order_], block)
        place = [0] * len(got)  # pairs and baskets are the same under the new ranks
        for new, old in enumerate(order_):
            place[old] = new
        new = F.array(*[F.lit(x) for x in place])
        a, b = F.get(new, F.col("a")), F.get(new, F.col("b"))
        out.f2 = first.f2.select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b"), "support")
        out.held = baskets(first).withColumn("items", F.array_sort(F.transform("items", lambda x: F.get(new, x))))
    return out


def numbered(rows: DataFrame, *order: str) -> DataFrame:
    """The rows and ``pos``: numbered densely in an order without ties, that of the columns if none is given. Ranges are numbered each for itself and moved by the sizes of those before (one row a range)."""
    order = order or rows.columns
    held = cut(rows.repartitionByRange(*order).withColumn("part", F.spark_partition_id()))  # written once, so that ranges cannot differ between both uses
    sizes = held.groupBy("part").agg(F.count("*").alias("size")).groupBy().agg(F.collect_list(F.struct("part", "size")).alias("sizes"))
    before = sizes.select(F.explode("sizes").alias("p"), "sizes").select("p.part", F.aggregate(F.filter("sizes", lambda q: q["part"] < F.col("p.part")), F.lit(0).cast("long"), lambda total, q: total + q["size"]).alias("before"))
    return held.withColumn("at", F.row_number().over(Window.partitionBy("part").orderBy(*order))).join(F.broadcast(before), "part").select(*rows.columns, (F.col("before") + F.col("at") - 1).alias("pos"))


def _encode_many(spark, long, n, need, counts, order, block) -> Encoded:
    """``encode`` for more items than the driver should hold."""
    named = counts.select(F.col("item").alias("name"), "support")
    if order == "support_desc":
        placed = numbered(named.withColumn("last", -F.col("support")), "last", "name")
    else:
        placed = numbered(named, *(("name",) if order == "lex" else ("support", "name")))
    table = cut(placed.select(F.col("pos").cast("int").alias("rank"), "support", "name"))
    counts.unpersist()
    size, total = table.agg(F.count("*"), F.sum("support")).first()
    made = lambda t: Encoded(spark, n, need, size, total, None, t, _rows(long, t, size, block), long)
    first = made(table)
    if order != "class_size":
        return first
    # fewest frequent partners first, then support; pairs and baskets are the same under the new ranks
    partners = frequent_pairs(first).select(F.explode(F.array("a", "b")).alias("rank")).groupBy("rank").agg(F.count("*").alias("partners"))
    places = cut(numbered(table.join(partners, "rank", "left").fillna(0, ["partners"]), "partners", "support", "name").withColumn("pos", F.col("pos").cast("int")))
    out = made(places.select(F.col("pos").alias("rank"), "support", "name"))
    a, b = (places.select(F.col("rank").alias(c), F.col("pos").alias(f"p{c}")) for c in "ab")
    moved = frequent_pairs(first).join(a, "a").join(b, "b")
    out.f2 = moved.select(F.least("pa", "pb").alias("a"), F.greatest("pa", "pb").alias("b"), "support").persist()
    lone = places.where("partners = 0").count()
    out.few = _moved(baskets(first), places.where("partners > 0") if _pays(size - lone, size) else places, size - lone)
    return out


def _pays(paired: int, size: int) -> bool:
    """Baskets are written anew without the items that have no frequent partner if these are half of the items."""
    return 2 * paired <= size


def _moved(held: DataFrame, places: DataFrame, size: int) -> DataFrame:
    """Baskets under new ranks: ``pos`` for ``rank``; without items that have none, equal ones united."""
    places = places.select("rank", "pos")
    one = held.select("*", F.explode("items").alias("rank")).join(F.broadcast(places) if size <= BROADCAST_ITEMS else places, "rank")
    own = one.groupBy("items").agg(F.array_sort(F.collect_list("pos")).alias("own"), *(F.first(c).alias(c) for c in ("n", "h1", "h2")))
    return own.groupBy(F.col("own").alias("items")).agg(F.sum("n").alias("n"), F.bit_xor("h1").alias("h1"), F.bit_xor("h2").alias("h2")).persist()


def encode_grid(long: DataFrame, grid) -> list[Encoded]:
    """What ``encode`` gives for each share or count of a grid, rare items first. The rows are read once, into the different baskets of all their items;
    supports, baskets and pairs of the lowest threshold come from these, and those of a higher one are what is left without the items below it, which have the first ranks."""
    spark, rows = long.sparkSession, long.where("tid is not null and item is not null").select("tid", "item")
    hashes = [F.bit_xor("h1").alias("h1"), F.bit_xor("h2").alias("h2")]
    own = rows.groupBy("tid").agg(F.collect_set("item").alias("names"))
    whole = own.groupBy(F.array_sort("names").alias("names")).agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("tid")).alias("h1"), F.bit_xor(F.xxhash64("tid", F.lit(1))).alias("h2")).persist()
    n = whole.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first().n
    needs = [to_abs(s, n) for s in grid]
    least = min(needs)
    found = whole.select(F.explode("names").alias("item"), "n").groupBy("item").agg(F.sum("n").alias("support")).where(F.col("support") >= least).toArrow()
    got = sorted(zip(found["item"].to_pylist(), found["support"].to_pylist()), key=lambda r: (r[1], r[0].encode()))
    base = _ranked(spark, members(long), n, least, got, BLOCK)
    table = base.table().select(F.col("name").alias("item"), "rank")
    ranked = whole.select("*", F.explode("names").alias("item")).join(F.broadcast(table) if len(got) <= BROADCAST_ITEMS else table, "item")
    ranked = ranked.groupBy("names").agg(F.array_sort(F.collect_list("rank")).alias("items"), *(F.first(c).alias(c) for c in ("n", "h1", "h2")))
    base.held = ranked.groupBy("items").agg(F.sum("n").alias("n"), *hashes).persist()
    out = []
    for need in needs:
        gone = sum(s < need for _, s in got)
        e = _ranked(spark, base.long, n, need, got[gone:], BLOCK) if gone else replace(base, need=need, few=None, entries={})
        rest = baskets(base).select(F.transform(F.filter("items", lambda x: x >= gone), lambda x: x - gone).alias("items"), "n", "h1", "h2").where(F.size("items") > 0)
        e.held = rest.groupBy("items").agg(F.sum("n").alias("n"), *hashes).persist() if gone else base.held
        e.f2 = frequent_pairs(base).where(F.col("support") >= need).select((F.col("a") - gone).alias("a"), (F.col("b") - gone).alias("b"), "support")
        out.append(e)
    return out


def _table(spark, ranks, supports, names) -> DataFrame:
    import pyarrow as pa

    return spark.createDataFrame(pa.table({"rank": pa.array(ranks, pa.int32()), "support": pa.array(supports, pa.int64()), "name": pa.array(names, pa.string())}))


def _rows(long, table, size, block) -> DataFrame:
    """(tid, item, block) by ranks; a long table is hashed part by part."""
    named = table.select(F.col("name").alias("item"), "rank")
    return long.join(F.broadcast(named) if size <= BROADCAST_ITEMS else named.hint("shuffle_hash"), "item").select("tid", F.col("rank").alias("item"), F.expr(f"tid div {block}").alias("block"))


def _ranked(spark, long, n, need, got, block) -> Encoded:
    items, supports = [x for x, _ in got], [int(s) for _, s in got]
    table = _table(spark, list(range(len(got))), supports, items)
    return Encoded(spark, n, need, len(got), sum(supports), (items, supports), None, _rows(long, table, len(got), block), long)


def baskets(e: Encoded) -> DataFrame:
    """(items, n, h1, h2): the different baskets of frequent items, how many transactions have each, and the exclusive or of two hashes of their tids."""
    if e.held is None:
        own = e.rows.groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))
        e.held = own.groupBy("items").agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("tid")).alias("h1"), F.bit_xor(F.xxhash64("tid", F.lit(1))).alias("h2")).persist()
    return e.held


def paired_baskets(e: Encoded) -> DataFrame:
    """The same of the items that have a frequent partner, as only these are in longer sets; with the others too, if they are too few to pay."""
    if e.few is None:
        paired = frequent_pairs(e).select(F.explode(F.array("a", "b")).alias("rank")).distinct()
        size = paired.count() if e.size > LITERAL_ITEMS else e.size
        e.few = _moved(baskets(e), paired.withColumn("pos", F.col("rank")), size) if _pays(size, e.size) else baskets(e)
    return e.few


# ---------------------------------------------------------------- pairs

def pairs_horizontal(e: Encoded) -> DataFrame:
    """(a, b, support) of item pairs, counted inside baskets, equal baskets once: partial counts before the shuffle."""
    first = baskets(e).select("n", F.col("items").alias("i"), F.posexplode("items").alias("k", "a"))  # one item at a time, so a long basket's pairs are never held at once
    return first.select("n", "a", F.explode(F.slice("i", F.col("k") + 2, F.size("i"))).alias("b")).groupBy("a", "b").agg(F.sum("n").alias("support"))


def pairs_by_intersection(e: Encoded) -> DataFrame:
    """The same from all pairs of vertical lists, block by block."""
    v = vertical(e)
    joined = v.alias("x").join(v.alias("y"), (F.col("x.block") == F.col("y.block")) & (F.col("x.item") < F.col("y.item")))
    return joined.select(F.col("x.item").alias("a"), F.col("y.item").alias("b"), F.size(F.array_intersect("x.tids", "y.tids")).alias("n")).groupBy("a", "b").agg(F.sum("n").alias("support")).where("support > 0")


def pairs_recovered(e: Encoded) -> DataFrame:
    """The same by recovering baskets from vertical lists, one block at a time, and counting in tiles of a triangle (``TILE`` items square)."""
    n = len(e.items)

    def count(own):
        import numpy as np
        import pandas as pd

        tids = np.concatenate([np.asarray(t) for t in own.tids])
        item = np.repeat(own.item.to_numpy(), [len(t) for t in own.tids])
        distinct, row = np.unique(tids, return_inverse=True)
        order = np.argsort(item, kind="stable")
        item, row = item[order], row[order]
        starts = list(range(0, n, TILE))
        cut = np.searchsorted(item, [*starts, n])

        def grid(t, k):  # baskets k.. of items in a tile
            r = row[cut[t]:cut[t + 1]]
            some = (r >= k) & (r < k + 16384)
            out = np.zeros((min(16384, len(distinct) - k), min(TILE, n - starts[t])), np.float32)
            out[r[some] - k, item[cut[t]:cut[t + 1]][some] - starts[t]] = 1
            return out

        found = []
        for x in range(len(starts)):
            for y in range(x, len(starts)):
                total = sum(np.rint(grid(x, k).T @ grid(y, k)).astype(np.int64) for k in range(0, len(distinct), 16384))
                a, b = np.nonzero(np.triu(total, 1) if x == y else total)
                found.append((a + starts[x], b + starts[y], total[a, b]))
        a, b, c = (np.concatenate(z) for z in zip(*found))
        return pd.DataFrame({"a": a.astype("int32"), "b": b.astype("int32"), "n": c})

    # a group is a whole block, however Arrow cuts its batches
    return vertical(e).groupBy("block").applyInPandas(count, "a int, b int, n long").groupBy("a", "b").agg(F.sum("n").alias("support"))


def frequent_pairs(e: Encoded, how=pairs_horizontal) -> DataFrame:
    if e.f2 is None:
        e.f2 = how(e).where(F.col("support") >= e.need).persist()
    return e.f2


# ---------------------------------------------------------------- layouts

def vertical(e: Encoded) -> DataFrame:
    """(item, block, tids): sorted lists by block of transactions."""
    return e.rows.groupBy("item", "block").agg(F.array_sort(F.collect_set("tid")).alias("tids"))


def coded(e: Encoded) -> DataFrame:
    """(block, code, items) of the different baskets, ``BLOCK`` of them in a block at most: a code is the place in the block and, in its last ``WEIGHT`` bits, the number of transactions."""
    held = cut(baskets(e).select("items", "n").withColumn("id", F.monotonically_increasing_id()))  # numbers are fixed once they are written
    return held.select(F.shiftright("id", 20).alias("block"), (F.shiftleft(F.col("id").bitwiseAND(BLOCK - 1), WEIGHT) + F.col("n")).alias("code"), "items")


def weight(codes):
    """Transactions of a list of codes."""
    return F.aggregate(codes, F.lit(0).cast("long"), lambda total, c: total + c.bitwiseAND((1 << WEIGHT) - 1))


def coded_lists(held: DataFrame) -> DataFrame:
    """(item, block, tids): sorted lists of codes by block."""
    return held.select("block", "code", F.explode("items").alias("item")).groupBy("item", "block").agg(F.array_sort(F.collect_list("code")).alias("tids"))


def to_horizontal(v: DataFrame) -> DataFrame:
    """(tid, items) again from vertical lists."""
    return v.select("item", F.explode("tids").alias("tid")).groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


def diff_root(e: Encoded) -> DataFrame:
    """(item, block, tids) of the transactions that lack each item; a block that an item misses counts whole."""
    universe = e.long.select("tid").distinct().select("tid", F.expr(f"tid div {BLOCK}").alias("block")).groupBy("block").agg(F.array_sort(F.collect_list("tid")).alias("all"))
    items = e.spark.createDataFrame([(i,) for i in range(len(e.items))], "item int")
    grid = universe.crossJoin(F.broadcast(items))  # one row for each block and frequent item
    return grid.join(vertical(e), ["item", "block"], "left").select("item", "block", F.when(F.col("tids").isNull(), F.col("all")).otherwise(F.array_except("all", "tids")).alias("tids"))


def choose_root_layout(e: Encoded) -> str:
    """The smaller of both root forms, from supports alone."""
    held = sum(e.supports)
    return "diffs" if e.n * len(e.items) - held < held else "tids"
