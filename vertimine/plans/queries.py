"""Registered queries of the itemset engine: name -> (Spark, DuckDB SQL or None)."""

from __future__ import annotations

from vertimine.operators import baselines as B
from vertimine.operators import encode as E
from vertimine.operators import families as A
from vertimine.operators import metrics as M
from vertimine.operators.closed import mine_closed
from vertimine.operators.frequent import expand_class, mine_frequent
from vertimine.operators.maximal import mine_maximal
from vertimine.plans.oracles import FORM, PARTS, family_sql, levels_sql
from vertimine.plans.workloads import baskets, duckdb_sql

#: workload -> (minimum support, levels that the SQL goes to)
MAIN = {"W1": ("0.005", 5), "W4": ("0.5", 6), "W6": ("0.3", 9), "W9": ("0.4", 9)}
MORE = {"W2": ("0.005", 4), "W3": (3, 3), "W5": ("0.2", 5), "W7": ("0.3", 8), "W8": ("0.01", 4), "W10": ("0.05", 6), "W11": ("0.3", 4), "W12": ("0.5", 3), "W14": ("0.5", 6), "W15": ("0.4", 10), "W16": ("0.7", 7)}
EVERY = MAIN | MORE

Q: dict = {}


def _add(name: str, make, sql: str | None) -> None:
    Q[name] = (make, sql)


def _mined(name: str, w: str, make, family: str = "family", **more) -> None:
    s, levels = EVERY[w]
    _add(f"{name}_{w}", lambda spark, d: make(baskets(spark, d, w), s), family_sql(w, s, family, levels=levels, **more))


def _measured(name: str, w: str, make, select: str) -> None:
    s, levels = EVERY[w]
    _add(f"{name}_{w}", lambda spark, d: make(baskets(spark, d, w), s), f"{levels_sql(w, s, levels)} {select}")


for _w in EVERY:
    _mined("frequent_diffs", _w, lambda b, s: mine_frequent(b, s, "diffs"))
    _mined("closed_diffs", _w, lambda b, s: mine_closed(b, s), "closed")
    _mined("maximal_diffs", _w, lambda b, s: mine_maximal(b, s), "maximal")
    _add(f"dataset_profile_{_w}", lambda spark, d, w=_w: M.dataset_profile(baskets(spark, d, w)), f"SELECT count(DISTINCT item) AS items, count(DISTINCT tid) AS records, count(*) AS entries, round(count(*) / count(DISTINCT tid), 6) AS mean_length, round(count(*) / count(DISTINCT tid) / count(DISTINCT item), 6) AS density FROM ({duckdb_sql(_w)}) q")
    _measured("db_size", _w, M.db_size, "SELECT (SELECT count(*) FROM long) AS full_entries, sum(c)::BIGINT AS tid_entries, sum(p - c)::BIGINT AS diff_entries FROM f1")
    _measured("avg_list_size_by_length", _w, M.avg_list_size_by_length, "SELECT k, count(*) AS itemsets, sum(c)::BIGINT AS tid_entries, sum(p - c)::BIGINT AS diff_entries, round(sum(c) / count(*), 6) AS avg_tids, round(sum(p - c) / count(*), 6) AS avg_diffs FROM family GROUP BY k")
    _measured("family_sizes", _w, M.family_sizes, "SELECT 'frequent' AS family, count(*) AS n, max(k) AS longest FROM family UNION ALL SELECT 'closed', count(*), max(k) FROM closed UNION ALL SELECT 'maximal', count(*), max(k) FROM maximal")
for _w in MAIN:
    for _layout in ("tids", "rootdiff", "adaptive", "diff_from_3"):
        _mined(f"frequent_{_layout}", _w, lambda b, s, y=_layout: mine_frequent(b, s, y))
    _mined("closed_tids", _w, lambda b, s: mine_closed(b, s, "tids"), "closed")
    _mined("closed_of", _w, lambda b, s: A.closed_of(mine_frequent(b, s)), "closed")
    _mined("maximal_of", _w, lambda b, s: A.maximal_of(mine_frequent(b, s)), "maximal")
    _mined("maximal_tids", _w, lambda b, s: mine_maximal(b, s, "tids"), "maximal")
    _mined("maximal_nofocus", _w, lambda b, s: mine_maximal(b, s, focus=False), "maximal")
    _mined("maximal_noprune", _w, lambda b, s: mine_maximal(b, s, prune=False), "maximal")
    _mined("maximal_lex", _w, lambda b, s: mine_maximal(b, s, order="lex"), "maximal")
    _mined("maximal_waves", _w, lambda b, s: mine_maximal(b, s, waves=2), "maximal")
    _measured("f1", _w, lambda b, s: E.frequent_items(b, s), "SELECT s[1] AS item, c::BIGINT AS support FROM f1")
    for _how in ("horizontal", "recovered", "by_intersection"):
        def _pairs(b, s, how=_how):
            e = E.encode(b, s)
            f2 = E.frequent_pairs(e, getattr(E, f"pairs_{how}"))
            return e.decode(f2.selectExpr("array(a, b) AS ranks", "support"))

        _measured(f"f2_{_how}", _w, _pairs, f"SELECT {FORM} FROM family WHERE k = 2")
    _measured("avg_list_size", _w, M.avg_list_size, "SELECT count(*) AS itemsets, sum(c)::BIGINT AS tid_entries, sum(p - c)::BIGINT AS diff_entries, round(sum(c) / nullif(sum(p - c), 0), 6) AS ratio FROM family")
    _measured("reduction_ratio", _w, M.reduction_ratio, "SELECT k, count(*) AS extensions, count(*) FILTER (p <= 2 * c) AS beneficial, sum(c)::BIGINT AS tid_entries, sum(p - c)::BIGINT AS diff_entries FROM family WHERE k > 1 GROUP BY k")
    _measured("pair_shrink", _w, M.pair_shrink, "SELECT (SELECT count(*) FROM f1) AS items, (SELECT sum(c)::BIGINT FROM f1) AS item_support, count(*) AS pairs, coalesce(sum(c), 0)::BIGINT AS pair_support FROM f2")
    _measured("longest", _w, M.longest, "SELECT max(k) AS longest FROM family")
    _measured("crossover_level", _w, M.crossover_level, "SELECT min(k) AS level FROM (SELECT k FROM family GROUP BY k HAVING sum(p - c) < sum(c)) q")
    _measured("initialization_cost", _w, M.initialization_cost, "SELECT (4 * sum(c) * (count(*) - 1))::BIGINT AS intersection_bytes, (4 * sum(c))::BIGINT AS horizontal_bytes, count(*) * (count(*) - 1) // 2 AS all_pairs, (SELECT count(*) FROM f2) AS frequent_pairs, count(*) * (count(*) - 1) // 2 - (SELECT count(*) FROM f2) AS intersections_avoided FROM f1")
    _add(f"counters_{_w}", lambda spark, d, w=_w: M.counters(baskets(spark, d, w), EVERY[w][0]), None)
for _w in ("W1", "W6"):
    for _name in ("levelwise_frequent", "bitvector_frequent", "prefixtree_frequent", "partition_frequent", "sql_vertical_frequent"):
        _mined(_name, _w, getattr(B, _name))
    _mined("bitvector_rungroup", _w, lambda b, s: B.bitvector_frequent(b, s, codec="rungroup"))
    _add(f"work_{_w}", lambda spark, d, w=_w: M.work(baskets(spark, d, w), EVERY[w][0]), None)
for _w in ("W4", "W6"):
    _mined("lookahead_maximal", _w, B.lookahead_maximal, "maximal")
    _mined("projection_maximal", _w, B.projection_maximal, "maximal")
for _name in ("prefixtree_closed", "levelwise_closed"):
    _mined(_name, "W6", getattr(B, _name), "closed")
_mined("prefixtree_closed", "W1", B.prefixtree_closed, "closed")
_mined("two_ended_maximal", "W6", B.two_ended_maximal, "maximal")
_mined("bruteforce_frequent", "W6", B.bruteforce_frequent)
_add("random_maximal_W6", lambda spark, d: B.random_maximal(baskets(spark, d, "W6"), "0.3"), None)
for _order in ("lex", "support_desc", "class_size"):
    _mined(f"frequent_{_order}", "W6", lambda b, s, o=_order: mine_frequent(b, s, order=o))
for _p in ("levels", "rows"):
    _mined(f"frequent_{_p}", "W6", lambda b, s, p=_p: mine_frequent(b, s, physical=p))
_mined("frequent_levels_tids", "W6", lambda b, s: mine_frequent(b, s, "tids", physical="levels"))
for _w in ("W4", "W6"):
    for _layout in ("tids", "diffs"):
        _mined(f"closed_levels_{_layout}", _w, lambda b, s, y=_layout: mine_closed(b, s, y, physical="levels"), "closed")
        _mined(f"maximal_levels_{_layout}", _w, lambda b, s, y=_layout: mine_maximal(b, s, y, physical="levels"), "maximal")
_mined("expand_closed", "W6", lambda b, s: A.expand_closed(mine_closed(b, s)))
_mined("expand_maximal", "W6", lambda b, s: A.expand_maximal(mine_maximal(b, s)), select="array_to_string(s, '|') AS itemset, k::INT AS k")
_measured("closure_support", "W6", lambda b, s: A.closure_support(mine_closed(b, s), E.encode(b, s).spark.createDataFrame([("price>=050k|price>=100k",), ("price>=050k|status!=F",), ("price>=050k|price>=100k|price>=150k|price>=200k|price>=250k|status!=P",)], "itemset string")),
          "SELECT q.itemset, any_value(f.c)::BIGINT AS support FROM (VALUES ('price>=050k|price>=100k'), ('price>=050k|status!=F'), ('price>=050k|price>=100k|price>=150k|price>=200k|price>=250k|status!=P')) q(itemset) LEFT JOIN family f ON array_to_string(f.s, '|') = q.itemset GROUP BY q.itemset")
_measured("support_of", "W6", lambda b, s: A.support_of(b, E.encode(b, s).spark.createDataFrame([("price>=050k|status!=F",), ("price>=050k|price>=100k",)], "itemset string")), "SELECT array_to_string(s, '|') AS itemset, c::BIGINT AS support FROM f2 WHERE array_to_string(s, '|') IN ('price>=050k|status!=F', 'price>=050k|price>=100k')")
_measured("class_of", "W6", lambda b, s: A.class_of(mine_frequent(b, s), 1), "SELECT array_to_string(s, '|') AS itemset, s[1] AS class FROM family")
_measured("expand_class", "W6", lambda b, s: expand_class(b, s, ["price>=050k"]), "SELECT item, count(*) AS support, count(*) >= (SELECT m FROM need) AS frequent FROM long WHERE item > 'price>=050k' AND tid IN (SELECT tid FROM long WHERE item = 'price>=050k') GROUP BY item")
RULES = "SELECT array_to_string(p.x, '|') AS antecedent, array_to_string(p.y, '|') AS consequent, p.c::BIGINT AS support, p.c / a.c AS confidence FROM parts p JOIN family a ON a.s = p.x WHERE p.c / a.c > 0.8"
for _w in ("W1", "W6", "W15"):
    _add(f"rules_{_w}", lambda spark, d, w=_w: A.association_rules(mine_frequent(baskets(spark, d, w), EVERY[w][0]), 0.8), f"{levels_sql(_w, *EVERY[_w])}, {PARTS} {RULES}")
_measured("to_horizontal", "W6", lambda b, s: (lambda e: E.to_horizontal(E.vertical(e)).selectExpr("tid", "size(items) AS n"))(E.encode(b, s)), "SELECT tid, count(*)::INT AS n FROM b GROUP BY tid")
_measured("diff_root", "W6", lambda b, s: (lambda e: E.diff_root(e).groupBy("item").agg({"block": "count"}).join(e.decode(E.diff_root(e).selectExpr("array(item) AS ranks", "size(tids) AS support", "item"), "item").groupBy("item", "itemset").sum("support"), "item").selectExpr("itemset", "`sum(support)` AS diff_entries"))(E.encode(b, s)), "SELECT s[1] AS itemset, (p - c)::BIGINT AS diff_entries FROM f1")
_add("totals_W14", lambda spark, d: M.totals(baskets(spark, d, "W14"), "0.5"),
     f"{levels_sql('W14', '0.5', 6)}, parts AS (SELECT c, p FROM family WHERE k <> 2 UNION ALL SELECT (SELECT count(*) FROM b u JOIN b v ON u.tid = v.tid WHERE u.item = x.s[1] AND v.item = y.s[1]), x.c FROM f1 x JOIN f1 y ON x.s[1] < y.s[1]) SELECT sum(c)::BIGINT AS tid_entries, sum(p - c)::BIGINT AS diff_entries FROM parts")
_add("totals_frequent_only_W14", lambda spark, d: M.totals(baskets(spark, d, "W14"), "0.5", "frequent_only"), f"{levels_sql('W14', '0.5', 6)} SELECT sum(c)::BIGINT AS tid_entries, sum(p - c)::BIGINT AS diff_entries FROM family")
_add("codec_bounds", lambda spark, d: M.codec_bounds(baskets(spark, d, "W1")), f"{levels_sql('W1', 1, 1)}, n AS (SELECT count(DISTINCT tid) AS n FROM long) SELECT s[1] AS item, c::BIGINT AS support, round(1 / (1407 / 4096 + 1 / (8192 * (c / n))), 6) AS worst, round(1 / (255 / 8192 + 1 / (8192 * (c / n))), 6) AS best FROM f1, n")
CODEC = """, pos AS (SELECT tid, row_number() OVER (ORDER BY tid) - 1 AS pos FROM (SELECT DISTINCT tid FROM long)), g AS (SELECT item, pos, pos - coalesce(lag(pos) OVER (PARTITION BY item ORDER BY pos), -1) - 1 AS gap FROM b JOIN pos USING (tid)),
r AS (SELECT item, sum((gap > 0)::INT) OVER (PARTITION BY item ORDER BY pos) AS run, pos, gap FROM g), q AS (SELECT item, run, count(*) AS ones, max(gap) AS zeros, max(pos) AS last FROM r GROUP BY item, run),
t AS (SELECT item, sum(ones + 1 + CASE WHEN zeros > 0 THEN zeros // 256 + 9 ELSE 0 END) AS bits, sum(ones) AS ones, count(*) AS runs, (SELECT count(*) FROM pos) - 1 - max(last) AS tail FROM q GROUP BY item)
SELECT item, ones::BIGINT AS ones, runs, (bits + CASE WHEN tail > 0 THEN tail // 256 + 9 ELSE 0 END)::BIGINT AS group_bits, runs * 64 AS run_length_bits, (ones * 32)::BIGINT AS tid_bits FROM t"""
for _w in ("W1", "W4", "W6"):
    _s, _l = EVERY[_w]
    _add(f"codec_bits_{_w}", lambda spark, d, w=_w: M.codec_bits(baskets(spark, d, w), EVERY[w][0]), levels_sql(_w, _s, 2) + CODEC)
_add("closed_diffs_W13", lambda spark, d: mine_closed(baskets(spark, d, "W13"), "0.95"), f"SELECT string_agg(item, '|' ORDER BY item) AS itemset, count(*)::INT AS k, any_value(c) AS support FROM (SELECT item, count(*) AS c FROM ({duckdb_sql('W13')}) q GROUP BY item HAVING count(*) = (SELECT count(*) FROM pages)) z")
_add("maximal_diffs_W13", lambda spark, d: mine_maximal(baskets(spark, d, "W13"), "0.95"), Q["closed_diffs_W13"][1])


def _others():
    from vertimine.plans import experiments, surroundings
    from vertimine.streaming import queries as streams

    return experiments, surroundings, streams


def queries() -> dict:
    out = {k: make for k, (make, _) in Q.items()}
    for module in _others():
        out |= module.queries()
    return out


def oracle_sql() -> dict[str, str]:
    out = {k: sql for k, (_, sql) in Q.items() if sql}
    for module in _others():
        out |= module.oracle_sql()
    return out
