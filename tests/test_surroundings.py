import random

from test_miners import CLOSED, FREQUENT, MAXIMAL, rows, table
from vertimine.operators import encode as E
from vertimine.operators import relational as R
from vertimine.operators.closed import mine_closed
from vertimine.operators.frequent import mine_frequent
from vertimine.operators.maximal import mine_maximal
from vertimine.plans import experiments as X
from vertimine.plans.workloads import RUNNING, baskets
from vertimine.sources import item_lists as S

SMALL = "/root/testdata/sf0.001"


def test_sources_and_sinks(spark, tmp_path):
    path = str(tmp_path / "lists.txt")
    open(path, "w").write("\n".join(" ".join(RUNNING[t]) for t in sorted(RUNNING)) + "\n\n")
    assert rows(mine_frequent(S.read_item_lists(spark, path), 3)) == FREQUENT
    long = table(spark, RUNNING)
    for fmt in ("json", "csv", "orc", "parquet"):
        at = str(tmp_path / fmt)
        S.export_result(long, at, fmt)
        assert rows(mine_frequent(S.read_baskets(spark, at, fmt, "tid", "item"), 3)) == FREQUENT
    wide = str(tmp_path / "wide")
    spark.createDataFrame([(t, list(i)) for t, i in RUNNING.items()], "tid long, items array<string>").write.json(wide)
    assert rows(mine_frequent(S.read_baskets(spark, wide, "json", "tid", items="items"), 3)) == FREQUENT
    at = str(tmp_path / "vertical")
    S.write_vertical(E.vertical(E.encode(long, 3)), at)
    assert spark.read.parquet(at).selectExpr("sum(size(tids)) AS n").first().n == 23


def test_samples_give_whole_results(spark):
    for seed in range(3):
        r = random.Random(seed)
        long = table(spark, {t: r.sample("abcdef", r.randint(1, 5)) for t in range(60)})
        assert rows(R.sampled_frequent(long, "0.2", one_in=2)) == rows(mine_frequent(long, "0.2"))
    assert rows(R.sampled_frequent(table(spark, RUNNING), "0.5", one_in=1000)) == FREQUENT  # an empty sample: mined in full


def test_views_and_predicates(spark):
    long = table(spark, RUNNING)
    f = mine_frequent(long, 3)
    assert set(rows(R.containing(f, ["A"], ["T"], 2))) == {"A|C", "A|W", "A|C|W"}
    assert [r.itemset for r in R.top_itemsets(f, 3).collect()] == ["C", "C|W", "W"]
    R.register_sql(spark, f, mine_closed(long, 3), mine_maximal(long, 3))
    assert {r.itemset for r in spark.sql("SELECT itemset FROM closed").collect()} == CLOSED
    got = spark.sql("SELECT DISTINCT s.subset FROM maximal m, LATERAL itemset_subsets(m.itemset, 2) s").collect()
    assert {r.subset for r in got} == {k for k in FREQUENT if k.count("|") == 1}
    assert set(rows(mine_maximal(long, 3))) == MAXIMAL


def test_as_of_takes_the_latest_at_or_before(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9), (None, 3)], "key int, ts int")
    right = spark.createDataFrame([(1, 2, "x"), (1, 5, "y"), (1, 6, "z"), (2, 1, None)], "key int, ts int, v string")
    assert {(r.key, r.ts): r.last_v for r in R.as_of(left, right, "key", "ts", "v").collect()} == {(1, 5): "y", (1, 1): None, (2, 9): None, (None, 3): None}


def test_trends_over_thresholds(spark):
    dense, sparse = (X.mean_sizes(baskets(spark, SMALL, w), X.GRIDS[w][0]).collect() for w in ("W6", "W1"))
    assert all(r.ratio > 2 for r in dense) and all(r.ratio < 1 for r in sparse)
    sizes = {r.share: r for r in X.family_growth(baskets(spark, SMALL, "W6"), X.GRIDS["W6"][0]).collect()}
    low, high = sizes["0.3"], sizes["0.7"]
    assert low.maximal < low.closed < low.frequent and low.longest > high.longest
    by_length = {r.k: r for r in X.list_sizes(baskets(spark, SMALL, "W6"), ("0.3",)).collect()}
    means = [by_length[k].diff_entries / by_length[k].itemsets for k in sorted(by_length)]
    assert means[-1] < means[0] / 20  # diff lists collapse with length
    work = {(r.miner, r.layout): r.entries_touched for r in X.work_by_share(baskets(spark, SMALL, "W6"), ("0.3",)).collect()}
    assert all(work[m, "diffs"] * 2 < work[m, "tids"] for m in ("frequent", "closed", "maximal"))


def test_ranges(spark):
    from vertimine.operators import relational as R

    points = spark.createDataFrame([(i, i / 2) for i in range(-20, 60)] + [(99, None)], "id int, x double")
    ranges = spark.createDataFrame([("a", 0.0, 10.0), ("b", 9.5, 9.5), ("c", -3.2, 25.0), ("d", None, 4.0), ("e", 5.0, 1.0)], "name string, low double, high double")
    got = {(r.name, r.id) for r in R.within(points, ranges, "x", "low", "high", 4.0).collect()}
    assert got == {(n, i) for n, lo, hi in (("a", 0.0, 10.0), ("c", -3.2, 25.0)) for i in range(-20, 60) if lo <= i / 2 < hi}


def test_grid_is_encoded_once(spark):
    """Baskets, pairs and items of each share are those of a run of its own; rows with nulls and repeated rows count as before, and no row is cached."""
    from pyspark.sql import functions as F

    from vertimine.operators.encode import baskets as different
    from vertimine.operators.encode import encode, encode_grid, frequent_pairs

    rows = [(t, f"i{k}") for t in range(60) for k in range(9) if t % (k + 1) == 0 or (t * 7 + k) % 5 == 0]
    long = spark.createDataFrame(rows + rows[:20] + [(None, "i1"), (3, None), (99, "only")], "tid long, item string")
    grid = ("0.5", 15, "0.2", 1)
    for share, e in zip(grid, encode_grid(long, grid), strict=True):
        own = encode(long, share)
        assert (e.n, e.need, e.items, e.supports) == (own.n, own.need, own.items, own.supports)
        assert sorted(map(tuple, different(e).select("items", "n", "h1", "h2").collect())) == sorted(map(tuple, different(own).select("items", "n", "h1", "h2").collect()))
        assert sorted(map(tuple, frequent_pairs(e).select("a", "b", "support").collect())) == sorted(map(tuple, frequent_pairs(own).select("a", "b", "support").collect()))
    spark.catalog.clearCache()
    assert not encode_grid(long.where(F.lit(False)), ("0.5",))[0].items
    found = encode_grid(long, grid)
    assert not any(e.long.storageLevel.useMemory for e in found)
