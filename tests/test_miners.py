import random
from collections import Counter
from itertools import combinations

import numpy as np
import pytest

from vertimine.functions import codec
from vertimine.functions.lists import DIFFS, TIDS, both, extend, minus
from vertimine.operators import baselines as B
from vertimine.operators import encode as E
from vertimine.operators import families as A
from vertimine.operators import metrics as M
from vertimine.operators.closed import mine_closed
from vertimine.operators.frequent import mine_frequent
from vertimine.operators.maximal import mine_maximal
from vertimine.plans.workloads import RUNNING

FREQUENT = {"C": 6, "W": 5, "C|W": 5, "A": 4, "D": 4, "T": 4, "A|C": 4, "A|W": 4, "C|D": 4, "C|T": 4, "A|C|W": 4, "A|T": 3, "D|W": 3, "T|W": 3, "A|C|T": 3, "A|T|W": 3, "C|D|W": 3, "C|T|W": 3, "A|C|T|W": 3}
CLOSED = {"C", "C|W", "C|D", "C|T", "A|C|W", "C|D|W", "A|C|T|W"}
MAXIMAL = {"A|C|T|W", "C|D|W"}


def rows(df):
    return {r.itemset: r.support for r in df.collect()}


def table(spark, baskets):
    return spark.createDataFrame([(t, i) for t, items in baskets.items() for i in items], "tid long, item string")


@pytest.fixture(scope="module")
def running(spark):
    return table(spark, RUNNING)


@pytest.mark.parametrize("layout", ["tids", "diffs", "rootdiff", "adaptive", "diff_from_3"])
def test_running_example(running, layout):
    assert rows(mine_frequent(running, "0.5", layout)) == FREQUENT


@pytest.mark.parametrize("physical", ["levels", "rows"])
def test_physical_forms(running, physical):
    assert rows(mine_frequent(running, 3, "diffs", physical=physical)) == FREQUENT


def test_closed_and_maximal(running):
    for layout in ("tids", "diffs"):
        assert set(rows(mine_closed(running, 3, layout))) == CLOSED
        assert set(rows(mine_maximal(running, 3, layout))) == MAXIMAL


def test_recovered_pairs_over_batch_borders(spark):
    baskets = {t + 8 * k: "abcde"[:1 + t % 5] for k in range(3) for t in range(1, 8)}
    e = E.encode(table(spark, baskets), 1, block=8)
    want = sorted(map(tuple, E.pairs_horizontal(e).collect()))
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, "2")
    try:
        assert sorted(map(tuple, E.pairs_recovered(e).collect())) == want and len(want) == 10
    finally:
        spark.conf.set(key, before)


def test_totals_and_sizes(running):
    assert tuple(M.totals(running, 3).first()) == (76, 22)
    assert tuple(M.totals(running, 3, "frequent_only").first())[0] == 72
    assert tuple(M.db_size(running, 3).first()) == (23, 23, 7)
    sizes = {r.k: (r.avg_tids, r.avg_diffs) for r in M.avg_list_size_by_length(running, 3).collect()}
    assert sizes[2] == (3.75, 1.0) and sizes[3] == (3.2, 0.6) and sizes[4] == (3.0, 0.0)


def test_lookup(spark, running):
    got = rows(A.closure_support(mine_closed(running, 3), spark.createDataFrame([("A|T|W",), ("D|T",)], "itemset string")))
    assert got == {"A|T|W": 3, "D|T": None}
    assert rows(A.expand_closed(mine_closed(running, 3))) == FREQUENT


def oracle(baskets, need):
    items = sorted({i for b in baskets.values() for i in b})
    out = {}
    for k in range(1, len(items) + 1):
        for c in combinations(items, k):
            s = sum(set(c) <= set(b) for b in baskets.values())
            if s >= need:
                out["|".join(c)] = s
    return out


@pytest.mark.parametrize("seed", range(4))
def test_random_against_enumeration(spark, seed):
    r = random.Random(seed)
    baskets = {r.choice([1, 1 << 40]) * t - 7: r.sample("abcdefg", r.randint(1, 6)) for t in range(1, 13)}
    need = r.randint(2, 4)
    want = oracle(baskets, need)
    sets = {k: frozenset(k.split("|")) for k in want}
    maximal = {k for k in want if not any(sets[k] < s for s in sets.values())}
    closed = {k for k in want if not any(sets[k] < sets[j] and want[j] == want[k] for j in want)}
    long = table(spark, baskets)
    assert rows(mine_frequent(long, need, "adaptive")) == want
    assert set(rows(mine_closed(long, need, order=r.choice(["lex", "support_asc", "support_desc"])))) == closed
    for layout in ("tids", "diffs"):
        assert set(rows(mine_closed(long, need, layout, order="lex" if seed % 2 else "support_asc", physical="levels"))) == closed
        assert set(rows(mine_maximal(long, need, layout, physical="levels"))) == maximal
    assert rows(A.expand_closed(mine_closed(long, need))) == want
    for order in ("lex", "class_size"):
        assert set(rows(mine_maximal(long, need, order=order, waves=1 + seed % 2))) == maximal
    assert set(rows(B.two_ended_maximal(long, need))) == maximal
    seen = Counter()
    assert rows(B.lookahead_maximal(long, need, seen)) == {k: want[k] for k in maximal} and seen["passes"] >= 1
    assert rows(B.prefixtree_closed(long, need)) == {k: want[k] for k in closed}
    assert rows(B.bitvector_frequent(long, need, codec="rungroup")) == want
    assert set(rows(B.random_maximal(long, need, seed, 3))) <= maximal
    assert set(rows(B.projection_maximal(long, need))) == maximal
    assert set(rows(B.levelwise_closed(long, need))) == closed


def test_corner_cases(spark):
    empty = spark.createDataFrame([], "tid long, item string")
    assert rows(mine_frequent(empty, "0.5")) == {} and rows(mine_maximal(empty, 2)) == {} and rows(mine_closed(empty, 2)) == {}
    one = table(spark, {1: "ab"})
    assert set(rows(mine_maximal(one, 1))) == {"a|b"}
    assert rows(mine_frequent(one, 5)) == {}
    dirty = spark.createDataFrame([(1, "a"), (1, "a"), (2, "a"), (None, "a"), (3, None)], "tid long, item string")
    assert rows(mine_frequent(dirty, 2)) == {"a": 2}
    lonely = table(spark, {1: "ab", 2: "ab", 3: "c", 4: "c"})
    assert set(rows(mine_maximal(lonely, 2))) == {"a|b", "c"}


def test_large_classes_go_by_levels(running, monkeypatch):
    from vertimine.operators import closed, maximal

    def refuse(*_):
        raise AssertionError("one task would hold a whole class")

    monkeypatch.setattr(closed, "TASK_ENTRIES", 1)
    monkeypatch.setattr(maximal, "TASK_ENTRIES", 1)
    monkeypatch.setattr(closed, "closed_by_classes", refuse)
    assert set(rows(mine_closed(running, 3))) == CLOSED and set(rows(mine_maximal(running, 3))) == MAXIMAL


def test_rules_against_definition(running):
    got = {(r.antecedent, r.consequent): (r.support, r.confidence) for r in A.association_rules(mine_frequent(running, 3), 0.7, strict=False).collect()}
    want = {}
    for whole, s in FREQUENT.items():
        items = whole.split("|")
        for k in range(1, len(items)):
            for x in combinations(items, k):
                c = s / FREQUENT["|".join(x)]
                if c >= 0.7:
                    want["|".join(x), "|".join(i for i in items if i not in x)] = (s, c)
    assert got == want


def test_dense_numbers(spark):
    ids = [5, -3, 1 << 50, 77, 0]
    got = {r.tid: r.pos for r in M.numbered(spark.createDataFrame([(i,) for i in ids], "tid long")).collect()}
    assert got == {t: k for k, t in enumerate(sorted(ids))}


def test_threshold_is_exact():
    assert E.to_abs("0.3", 15000) == 4500 and E.to_abs("0.1", 3) == 1


def test_difference_identity():
    r = np.random.default_rng(1)
    for _ in range(200):
        p = np.unique(r.integers(0, 60, 40))
        x, y = (p[r.random(len(p)) < 0.7] for _ in range(2))
        tx, ty = (0, len(x), TIDS, x), (1, len(y), TIDS, y)
        dx, dy = (0, len(x), DIFFS, minus(p, x)), (1, len(y), DIFFS, minus(p, y))
        for a in (tx, dx):
            for b in (ty, dy):
                for form in (TIDS, DIFFS):
                    support, got, lst = extend(a, b, form)
                    assert support == len(both(x, y))
                    assert sorted(lst) == sorted(both(x, y) if got == TIDS else minus(x, y))


def test_codec():
    for bits in ([1, 0] * 50 + [0] * 700, [1] * 300 + [0] * 257, [1] * 9, [0] * 256, []):
        assert codec.decode(codec.encode(bits)) == bits
    assert round(codec.worst_ratio(0.001), 2) == 2.15 and round(codec.best_ratio(1e9)) == 32


def test_no_cartesian_product(running):
    plan = mine_frequent(running, 3)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan


def test_item_list_source(spark):
    from vertimine.sources.item_lists import ItemListSource

    spark.dataSource.register(ItemListSource)
    got = spark.read.format("item_lists").option("lines", "A C T W;C D W;A C T W;A C D W;A C D T W;C D T").load()
    assert rows(mine_frequent(got, 3)) == FREQUENT


def test_definitions_on_odd_rows(spark):
    """Repeated and null rows, and names that hold bars."""
    dirty = spark.createDataFrame([(1, "x|y"), (1, "x|y"), (1, "z"), (2, "x|y"), (2, "z"), (3, "z"), (None, "z"), (4, None), (1, "z")], "tid long, item string")
    assert {r.item: r.support for r in E.frequent_items(dirty, 2).collect()} == {"x|y": 2, "z": 3}
    asked = spark.createDataFrame([("a", ["x|y"]), ("b", ["z", "x|y"]), ("c", ["x"]), ("d", ["z", "z"])], "itemset string, items array<string>")
    assert rows(A.support_of(dirty, asked)) == {"a": 2, "b": 2, "c": 0, "d": 3}
    found = mine_frequent(dirty, 2, names=True)
    of = lambda df: {tuple(r["items"]): r.support for r in df.collect()}
    assert of(found) == {("x|y",): 2, ("z",): 3, ("x|y", "z"): 2}
    assert of(A.closed_of(found)) == of(mine_closed(dirty, 2, names=True)) == {("z",): 3, ("x|y", "z"): 2}
    assert of(A.maximal_of(found)) == of(mine_maximal(dirty, 2, names=True)) == {("x|y", "z"): 2}
    assert of(A.expand_closed(mine_closed(dirty, 2, names=True))) == of(found)
    assert rows(A.closure_support(mine_closed(dirty, 2, names=True), asked)) == {"a": 2, "b": 2, "c": None, "d": 3}
    from vertimine.operators.frequent import expand_class

    assert [tuple(r) for r in expand_class(dirty, 2, ["x|y"]).collect()] == [("z", 2, True)]


def test_names_beyond_literals(running, monkeypatch):
    monkeypatch.setattr(E, "LITERAL_ITEMS", 2)
    monkeypatch.setattr(E, "BROADCAST_ITEMS", 2)
    assert rows(mine_frequent(running, 3)) == FREQUENT


def test_recovered_pairs_in_tiles(spark, running):
    E.TILE, before = 2, E.TILE
    try:
        e = E.encode(running, 1)
        assert sorted(map(tuple, E.pairs_recovered(e).collect())) == sorted(map(tuple, E.pairs_horizontal(e).collect()))
    finally:
        E.TILE = before


def test_work_counters(running):
    got = {(r.miner, r.layout, r.counter): r.value for r in M.work(running, 3, "lex").collect()}
    # one difference for each pair of a class: 3 + 2 + 2 + 2 + ... below each first item, counted from the frequent sets
    sets = {tuple(k.split("|")) for k in FREQUENT}
    pairs = sum(1 for x in sets for y in sets if len(x) == len(y) > 1 and x[:-1] == y[:-1] and x < y)
    assert got["frequent", "diffs", "intersections"] == got["frequent", "tids", "intersections"] == pairs
    assert got["frequent", "diffs", "entries_touched" if ("frequent", "diffs", "entries_touched") in got else "touched"] < got["frequent", "tids", "touched"]
    assert 3 <= got["frequent", "diffs", "peak_lists"] <= 6 and got["maximal", "diffs", "longest_combine"] == 3
    assert got["maximal", "tids", "peak_lists"] <= got["maximal", "tids", "longest_combine"] * 4


def test_check_status_saves_checks():
    from vertimine.functions import search as S

    r = np.random.default_rng(0)
    grid = r.random((60, 9)) < 0.85
    tids = [np.flatnonzero(c) for c in grid.T]
    own = sorted(((i, len(t), TIDS, t) for i, t in enumerate(tids)), key=lambda m: (m[1], m[0]))
    S.SUPPORTS.clear()
    count, known = Counter(), []
    S.grow_maximal((), own, 20, "diffs", known, True, True, count)
    frequent = [frozenset(c) for k in range(1, 10) for c in combinations(range(9), k) if grid[:, list(c)].all(axis=1).sum() >= 20]
    assert set(known) == {x for x in frequent if not any(x < y for y in frequent)} and count["checks_saved"] > 0


def test_packed_codes():
    r = np.random.default_rng(2)
    for share in (0.0, 0.001, 0.1, 0.9, 1.0):
        for n in (0, 1, 255, 256, 257, 5000):
            bits = (r.random(n) < share).astype(np.uint8)
            code = codec.pack(bits)
            assert codec.unpack(code).astype(int).tolist() == bits.tolist()
            text = codec.encode(bits.tolist())
            assert n == 0 or np.unpackbits(np.frombuffer(code[5:], np.uint8))[:len(text) - 1].tolist() == [int(c) for c in text[1:]]
