"""What a result may cost: whole plans and tasks, not only rows."""

from vertimine.operators import baselines as B
from vertimine.operators import encode as E
from vertimine.operators import families as A
from vertimine.operators.closed import mine_closed
from vertimine.operators.frequent import class_baskets, mine_frequent
from vertimine.operators.maximal import mine_maximal
from vertimine.operators.metrics import family_sizes
from vertimine.plans.workloads import baskets

SMALL = "/root/testdata/sf0.001"


def table(spark, held):
    return spark.createDataFrame([(t, i) for t, items in held.items() for i in items], "tid long, item string")


def rows(df):
    return {r.itemset: r.support for r in df.collect()}


def test_common_items_are_asked_once(spark):
    """As a subquery they were planned and broadcast again in each of 13 branches."""
    plan = baskets(spark, SMALL, "W7")._jdf.queryExecution().optimizedPlan().toString()
    assert "Anti" not in plan


def test_equal_baskets_are_one_group(spark):
    long = table(spark, {t: ("abc", "ab", "bd")[t % 3] for t in range(3000)})
    e = E.encode(long, 1000)
    assert E.baskets(e).count() == 3 and class_baskets(e, every=True).count() <= 9
    assert rows(mine_frequent(long, 1000, "tids", physical="levels")) == rows(mine_frequent(long, 1000)) == {"a": 2000, "b": 3000, "c": 1000, "d": 1000, "a|b": 2000, "a|c": 1000, "b|c": 1000, "b|d": 1000, "a|b|c": 1000}
    assert rows(mine_closed(long, 1000)) == {"b": 3000, "a|b": 2000, "a|b|c": 1000, "b|d": 1000}


def test_items_without_partners_have_no_task(spark, monkeypatch):
    monkeypatch.setattr(E, "LITERAL_ITEMS", 2)
    held = {t: [f"x{t // 3}"] for t in range(60)} | {100 + t: "ab" for t in range(3)}
    long = table(spark, held)
    assert class_baskets(E.encode(long, 3), every=True).select("a").distinct().count() == 2
    want = {f"x{k}": 3 for k in range(20)} | {"a|b": 3}
    assert rows(mine_closed(long, 3)) == rows(mine_maximal(long, 3)) == want


def test_baselines_count_equal_baskets_once(spark, monkeypatch):
    def refuse(*_):
        raise AssertionError("every transaction would meet every candidate")

    long = table(spark, {t: ("abc", "ab", "bd")[t % 3] for t in range(60)})
    want = {"a": 40, "b": 60, "c": 20, "d": 20, "a|b": 40, "a|c": 20, "b|c": 20, "b|d": 20, "a|b|c": 20}
    monkeypatch.setattr(B, "horizontal", refuse)
    assert rows(B.levelwise_frequent(long, 20)) == want
    assert rows(B.levelwise_closed(long, 20)) == {"b": 60, "a|b": 40, "a|b|c": 20, "b|d": 20}
    monkeypatch.setattr(B, "CHUNK", 2)  # several rows of candidates for a bucket
    assert rows(B.bitvector_frequent(long, 20, codec="rungroup")) == want
    asked = spark.createDataFrame([(k,) for k in (*want, "a|d", "a|b|d", "x")], "itemset string")
    assert rows(A.support_of(long, asked)) == want | {"a|d": 0, "a|b|d": 0, "x": 0}


def test_running_workload_reads_a_table(spark):
    from __spark_entry__ import queries

    for name in ("db_size_W14", "codec_bounds"):
        files = queries()[name](spark, SMALL).count() and baskets(spark, SMALL, "W1" if name == "codec_bounds" else "W14").inputFiles()
        assert any(("lineitem" if name == "codec_bounds" else "customer") in f for f in files)
    assert {r.item for r in queries()["codec_bounds"](spark, SMALL).collect()} == {r.item for r in baskets(spark, SMALL, "W1").select("item").distinct().collect()}


def test_expansion_mines_once(spark):
    made = spark.sparkContext.accumulator(0)

    def count(pdf):
        made.add(1)
        return pdf

    kind = "itemset string, k int, support long"
    result = spark.createDataFrame([("a|b|c", 3, 2)], kind).groupBy("k").applyInPandas(count, kind)
    assert rows(A.expand_closed(result)) == {k: 2 for k in ("a", "b", "c", "a|b", "a|c", "b|c", "a|b|c")} and made.value == 1


def test_many_items_stay_off_the_driver(spark, monkeypatch):
    """More than the literals of a plan are ranked in a written table: neither collected nor sent with each plan."""
    held = {t: [f"x{t // 3}"] for t in range(60)} | {100 + t: "abc" for t in range(3)} | {200 + t: "bcd" for t in range(4)} | {300 + t: ["c", f"x{t}"] for t in range(9)}
    long = table(spark, held)
    orders = {o: E.encode(long, 3, o) for o in E.ORDERS}
    of = lambda e: (e.n, e.need, e.size, e.total, e.items, e.supports, sorted(map(tuple, E.frequent_pairs(e).collect())))
    want = {o: of(e) for o, e in orders.items()}
    results = [rows(mine(long, 3)) for mine in (mine_frequent, mine_closed, mine_maximal)]
    sizes = {tuple(r) for r in family_sizes(long, 3).collect()}
    taken, whole = [], type(long).toArrow

    def watched(df):
        taken.append(whole(df))
        return taken[-1]

    monkeypatch.setattr(E, "LITERAL_ITEMS", 2)
    monkeypatch.setattr(type(long), "toArrow", watched)
    monkeypatch.setattr(E, "_table", None)  # no plan holds the names
    for broadcast in (E.BROADCAST_ITEMS, 2):
        monkeypatch.setattr(E, "BROADCAST_ITEMS", broadcast)
        assert [rows(mine(long, 3)) for mine in (mine_frequent, mine_closed, mine_maximal)] == results
        assert {tuple(r) for r in family_sizes(long, 3).collect()} == sizes
    assert max(t.num_rows for t in taken) <= 3
    assert {o: of(E.encode(long, 3, o)) for o in E.ORDERS} == want


def test_many_items_are_ordered_by_class_size_once(spark, monkeypatch):
    """Pairs and baskets come over to the new ranks, as they do for few items, instead of being counted and grouped again."""
    long = table(spark, {t: [f"x{t // 3}"] for t in range(60)} | {100 + t: "abc" for t in range(3)} | {200 + t: "bcd" for t in range(4)})
    want = rows(mine_maximal(long, 3, physical="class_tasks"))
    monkeypatch.setattr(E, "LITERAL_ITEMS", 2)
    e = E.encode(long, 3, "class_size")
    assert e.f2 is not None and e.held is None
    assert {(tuple(e.items[i] for i in r["items"]), r.n) for r in E.paired_baskets(e).collect()} == {(tuple(sorted(s, key=e.items.index)), n) for s, n in (("abc", 3), ("bcd", 4))}
    assert rows(mine_maximal(long, 3)) == want == {f"x{k}": 3 for k in range(20)} | {"a|b|c": 3, "b|c|d": 4}


def test_candidates_are_made_once(spark):
    """Both sides of the comparison of candidates ran the class tasks anew."""
    from vertimine.operators.closed import keep_closed
    from vertimine.operators.maximal import antichain

    kind = "ranks array<int>, support long"
    found = spark.createDataFrame([([1, 2], 2), ([1], 2), ([3], 5)], kind)
    made = spark.sparkContext.accumulator(0)

    def count(pdf):
        made.add(len(pdf))
        return pdf

    for runs, last in enumerate((antichain, lambda c: keep_closed(c, ["support"])), 1):
        assert {tuple(r.ranks) for r in last(found.groupBy("support").applyInPandas(count, kind)).collect()} == {(1, 2), (3,)}
        assert made.value == 3 * runs
