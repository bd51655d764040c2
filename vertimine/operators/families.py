"""Relations between the families: supports, closures, expansions and rules. Itemsets are sorted arrays here."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vertimine.operators.encode import members
from vertimine.operators.frequent import union_all
from vertimine.plans.lineage import cut


def as_array(result: DataFrame) -> DataFrame:
    """(itemset text, k, support, items). Results of miners with ``names`` have items; else the text is split at bars, which their items then must not hold."""
    return result if "items" in result.columns else result.withColumn("items", F.split("itemset", r"\|"))


def _like(result: DataFrame, *columns: str) -> list[str]:
    return [*columns, "items"] if "items" in result.columns else list(columns)


def shorter(column: str):
    """All subsets with one item less."""
    return F.transform(F.sequence(F.lit(0), F.size(column) - 1), lambda i: F.filter(F.col(column), lambda x, j: j != i))


def closed_of(frequent: DataFrame) -> DataFrame:
    """Sets without a superset of equal support (one more item is enough to look for)."""
    f = as_array(frequent)
    inner = f.where("k > 1").select(F.explode(shorter("items")).alias("items"), F.col("support"))
    return f.join(inner, ["items", "support"], "left_anti").select(*_like(frequent, "itemset", "k", "support"))


def maximal_of(frequent: DataFrame) -> DataFrame:
    """Sets without a frequent superset."""
    f = as_array(frequent)
    inner = f.where("k > 1").select(F.explode(shorter("items")).alias("items"))
    return f.join(inner, "items", "left_anti").select(*_like(frequent, "itemset", "k", "support"))


def subsets(result: DataFrame, max_k: int | None = None) -> DataFrame:
    """(items, support) of every nonempty subset with the largest support of a given superset; one plan a length, equal subsets united before they are shortened further."""
    f = cut(as_array(result).select("items", "support"))  # mined once, not again for each length
    k = f.agg(F.max(F.size("items"))).first()[0] or 0
    out, level = [], f.where(F.size("items") == k)
    while k >= 1:
        level = cut(level.groupBy("items").agg(F.max("support").alias("support")))
        if max_k is None or k <= max_k:
            out.append(level)
        k -= 1
        level = level.select(F.explode(shorter("items")).alias("items"), "support").where(F.size("items") > 0).unionByName(f.where(F.size("items") == k))
    return union_all(out) if out else f


def expand_closed(closed: DataFrame, max_k: int | None = None) -> DataFrame:
    """All frequent itemsets with supports from the closed ones: the largest support of a closed superset."""
    return subsets(closed, max_k).select(F.array_join("items", "|").alias("itemset"), F.size("items").alias("k"), *_like(closed, "support"))


def expand_maximal(maximal: DataFrame, max_k: int | None = None) -> DataFrame:
    """All frequent itemsets, without supports, from the maximal ones."""
    return subsets(maximal, max_k).select(F.array_join("items", "|").alias("itemset"), *_like(maximal), F.size("items").alias("k"))


def closure_support(closed: DataFrame, queries: DataFrame) -> DataFrame:
    """(itemset, support) of queries (itemset, and items if names hold bars): that of the smallest closed superset, null if infrequent. Compared under each query's first item."""
    c = as_array(closed).select(F.col("items").alias("big"), F.col("support").alias("s"), F.explode("items").alias("first"))
    q = as_array(queries).select("itemset", F.array_distinct("items").alias("items")).withColumn("first", F.get("items", F.lit(0)))
    return q.join(c, (q["first"] == c["first"]) & (F.size(F.array_except("items", "big")) == 0), "left").groupBy("itemset").agg(F.max("s").alias("support"))


def support_of(long: DataFrame, queries: DataFrame) -> DataFrame:
    """(itemset, support) of queries (itemset, and items if names hold bars) counted from the baskets: equal baskets once, which meet longer sets under their first two items."""
    asked = as_array(queries).select("itemset", F.array_sort(F.array_distinct("items")).alias("items"))
    sets = cut(asked.select("items").distinct())
    known = members(long).join(sets.select(F.explode("items").alias("item")).distinct(), "item", "left_semi")
    held = cut(known.groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("basket")).groupBy("basket").agg(F.count("*").alias("n")))
    one = held.select("n", F.explode("basket").alias("item")).groupBy("item").agg(F.sum("n").alias("support")).select(F.array("item").alias("items"), "support")
    more = sets.where(F.size("items") > 1).withColumn("first", F.get("items", F.lit(0))).withColumn("second", F.get("items", F.lit(1)))
    under = held.select("n", "basket", F.posexplode("basket").alias("k", "first")).join(more.select("first").distinct(), "first", "left_semi")
    pairs = under.select("n", "basket", "first", F.explode(F.slice("basket", F.col("k") + 2, F.size("basket"))).alias("second"))
    hits = pairs.join(more, ["first", "second"]).where((F.size("items") == 2) | (F.size(F.array_except("items", "basket")) == 0))
    counted = one.unionByName(hits.groupBy("items").agg(F.sum("n").alias("support")))
    return asked.join(counted, "items", "left").select("itemset", F.coalesce("support", F.lit(0)).alias("support"))


def class_of(result: DataFrame, length: int) -> DataFrame:
    """The class of each itemset: its first items."""
    return as_array(result).select("itemset", F.array_join(F.slice("items", 1, length), "|").alias("class"))


def association_rules(frequent: DataFrame, min_conf: float, need: int = 0, strict: bool = True) -> DataFrame:
    """antecedent, consequent, support, confidence; strict asks for more than the thresholds, else at least them.

    Antecedents shrink by one item a round: a shorter one is held by more baskets, so once a rule lacks
    confidence none with a smaller antecedent has it, and only confident rules are shortened."""
    f = as_array(frequent)
    known = f.select(F.col("items").alias("x"), F.col("support").alias("sx"))
    s, c = F.col("s"), F.col("s") / F.col("sx")
    good = (c > min_conf) & (s > need) if strict else (c >= min_conf) & (s >= need)
    level = f.where("k > 1").select("items", F.col("support").alias("s"), F.explode(shorter("items")).alias("x"))
    out = []
    while True:
        level = cut(level.join(known, "x").where(good))
        if out and level.isEmpty():
            break
        out.append(level.select(F.array_join("x", "|").alias("antecedent"), F.array_join(F.array_except("items", "x"), "|").alias("consequent"), s.alias("support"), c.alias("confidence")))
        level = level.where(F.size("x") > 1).select("items", "s", F.explode(shorter("x")).alias("x")).distinct()
    return union_all(out)
