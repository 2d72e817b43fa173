"""Spark forms against SQL on the smallest tables, plans, layouts, measures and errors."""

import pytest
from pyspark.sql import functions as F

from crestjoin import merge as M
from crestjoin.engine import Engine
from crestjoin.functions import conditions as C
from crestjoin.model import RankedInput, RankedNode, closed, flatten
from crestjoin.operators import joins
from crestjoin.operators.accuracy import recall_at_k, spark_measures
from crestjoin.operators.places import PlacedTable, placed
from crestjoin.operators.rounds import rounds
from crestjoin.plans import catalog, experiments
from crestjoin.plans import workloads as W
from crestjoin.sources import scratch
from crestjoin.sources.bands import BandedTable, Cursor, LaidBands, write_bands

#: One of each kind; the whole catalog is compared by the driver.
CHECKED = [
    "layers", "sweep_layers", "jts_layers", "grouped_layers", "delta_nested", "mat_delta", "bf_turns", "deep_turns", "lockstep_turns", "rounds_feasible_turns", "bf_extend", "key_threshold_key_part", "key_sorted_only_key_part",
    "key_balanced_key_part", "pa_deep", "hybrid_nation", "all_ones", "p_sweep_2_random", "balanced_fresh_4", "balanced_inherit_4", "flat_5", "shape_exponential_10", "eps_guarantee_5", "eps_zero", "binned_time", "asof_join", "band_scan", "udtf_group_pairs",
    "stream_distinct", "lockstep_cost_turns", "merge_geometric_mean_best_first", "theta_any_of_rounds", "theta_shares_item", "rank_three_ways", "near_count", "ntile_hist", "pct_rank", "view_then_purchase", "pa_unique", "stream_pairs", "stream_topk_state", "stream_session", "stream_sliding", "ranked_bands_source", "rollup_cost",
]


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, duck, small, name):
    df = catalog.QUERIES[name](spark, small)
    sql = duck.sql(catalog.ORACLES[name])
    names = sorted(df.columns)
    assert names == sorted(sql.columns)
    got = sorted(repr(tuple(r[c] for c in names)) for r in df.collect())
    assert got == sorted(repr(tuple(dict(zip(sql.columns, r))[c] for c in names)) for r in sql.fetchall())


def pairs(spark, a, b, k=10, theta=None, merge=None):
    schema = "id long, s long, x long"
    inputs = [RankedInput(n, spark.createDataFrame(r, schema), "s", "id", ["x"]) for n, r in (("a", a), ("b", b))]
    return RankedNode("ab", inputs, theta if theta is not None else [C.equal("a.x", "b.x")], merge or M.weighted_sum([2, 1]))


def test_edge_cases(spark):
    engine = Engine(spark)
    rows = [(i, 5, i % 2) for i in range(6)]
    for method in ("best_first", "rounds", "sweep", "join_then_sort", "deepening"):
        assert engine.topk(pairs(spark, [], rows), 5, method).df.count() == 0
        assert engine.topk(pairs(spark, rows, rows), 0, method).df.count() == 0
        assert engine.topk(pairs(spark, rows, rows), 100, method).df.count() == 18  # fewer answers than asked for
        none = [C.of(["a.x", "b.x"], lambda x, y: x > y + 100, lambda x, y: x > y + 100)]
        assert engine.topk(pairs(spark, rows, rows, theta=none), 3, method).df.count() == 0
        ties = [tuple(r) for r in engine.topk(pairs(spark, rows, rows), 4, method).df.select("a__id", "b__id").orderBy("rank").collect()]
        assert ties == [(0, 0), (0, 2), (0, 4), (1, 1)]
    with pytest.raises(ValueError):
        engine.topk(pairs(spark, rows, rows), -1)
    with pytest.raises(ValueError):
        engine.topk(pairs(spark, rows, rows), 1, "guess")
    with pytest.raises(ValueError):
        RankedNode("n", [], [], M.minimum())


def test_null_scores_are_rejected(spark):
    rows = [(1, None, 1), (2, 3, 1)]
    assert Engine(spark).topk(pairs(spark, rows, rows), 9, "join_then_sort").df.count() == 1
    strict = RankedInput("a", spark.createDataFrame(rows, "id long, s long, x long"), "s", "id", on_null="error")
    with pytest.raises(Exception, match="has no score"):
        strict.frame.collect()


@pytest.mark.parametrize("merge", [M.weighted_mean([3, 1]), M.minimum(), M.maximum(), M.product(), M.geometric_mean([1, 2]), M.power_mean(2, [1, 1])])
def test_merges_agree_in_both_forms(spark, merge):
    rows = [(i, (i * 7) % 11 + 1, i % 2) for i in range(8)]
    node = pairs(spark, rows, rows, merge=merge)
    a = [r["score"] for r in Engine(spark).topk(node, 6, "best_first").df.orderBy("rank").collect()]
    b = [r["score"] for r in Engine(spark).topk(node, 6, "join_then_sort").df.orderBy("rank").collect()]
    assert a == pytest.approx(b)


def test_plans(spark, small):
    lines = spark.read.parquet(f"{small}/lineitem.parquet")
    plan = lines.filter("l_extendedprice >= 104000").select("l_orderkey")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_extendedprice), GreaterThanOrEqual(l_extendedprice,104000.0)]" in plan
    assert "BroadcastNestedLoopJoin" not in catalog.QUERIES["binned_time"](spark, small)._jdf.queryExecution().toString()
    assert "BroadcastNestedLoopJoin" in catalog.QUERIES["bnl_time"](spark, small)._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in catalog.QUERIES["class_cap_rows"](spark, small)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in joins.class_cap(W.slices().build(spark, small), 30)._jdf.queryExecution().toString()


def test_band_layout_covers_all_rows_once(spark, small):
    source = RankedInput("o", spark.read.parquet(f"{small}/orders.parquet"), F.expr(W.cents("o_totalprice")), "o_orderkey")
    path = scratch.path(spark, "bands")
    write_bands(source, path, first=50)
    laid = BandedTable(spark, path)
    assert sum(r["rows"] for r in laid.manifest.values()) == source.frame.count() == laid.read(0, 99).select("o__o_orderkey").distinct().count()
    bands = [laid.manifest[b] for b in sorted(laid.manifest)]
    assert all(x["low"] > y["high"] for x, y in zip(bands, bands[1:]))
    cursor = Cursor(LaidBands(source, laid), "o", source.score, source.ids, 60)
    want = [r[0] for r in source.frame.orderBy(*source.order()).limit(200).select("o__o_orderkey").collect()]
    assert [cursor.row(i)[1][0] for i in range(200)] == want and cursor.read == 200


def test_nested_equals_flat_and_views(spark, small):
    engine = Engine(spark)
    engine.define_view("delta", W.delta_nested().build(spark, small))
    nested = engine.topk(engine.view("delta"), 10, "sweep").df.collect()
    assert nested == engine.topk(flatten(engine.view("delta")), 10, "rounds", step=256).df.collect()
    assert "Join" in engine.explain(engine.view("delta"), 10)


def test_cost_measures_and_recall(spark, small):
    node = W.turns().build(spark, small)
    result = Engine(spark, cs=1, cp=2).topk(node, 5, "best_first")
    assert result.measures.scanned == sum(result.measures.sorted.values()) > 0
    assert result.measures_df().first()["scanned"] == result.measures.scanned
    assert recall_at_k(result.df, joins.join_then_sort(node, 5), node.ids).first()["recall"] == 1.0


def test_trends(spark, small):
    """What the experiments should show: flat cost for moderate probabilities, rising for tiny ones; sub-linear cost in
    the number of answers; balanced trees read no less than flat ones."""
    p = {(r["weights"], r["d"]): r["scanned"] for r in experiments.by_probability(spark, small, 2, (1, 2, 20)).collect()}
    assert p["equal", 2] < 4 * p["equal", 1] and p["equal", 20] > p["equal", 2]
    k = {(r["shape"], r["k"]): r["scanned"] for r in experiments.by_outputs(spark, small, 2, (5, 50)).collect()}
    assert k["uniform", 50] < 10 * k["uniform", 5] and k["uniform", 50] < 50
    g = {r["k"]: r for r in experiments.greedy(spark, small, 2, (1, 30)).collect()}
    assert g[30]["recall"] >= 50 and g[30]["relative_access"] <= 100


def test_equalities_close_and_tell_states_apart(spark, small):
    theta = closed([C.equal("a.x", "b.x"), C.equal("c.x", "a.x"), C.same_mod("b.y", "d.y", 3), C.less("a.x", "d.x")])
    assert [sorted(c.aliases) for c in theta if c.implied] == [["b", "c"]]
    node = W.slices(4, 2).build(spark, small)
    assert len(node.stated()) == 3 and len(node.conditions()) == 6
    plan = joins.joined(node, joins.filtered(node))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join Inner") == 3 and "Cartesian" not in plan


@pytest.mark.parametrize("sf", ["0.01", "0.1"])
def test_exponential_scores_need_few_rows_and_little_space(spark, sf):
    got = {r["k"]: r for r in experiments.by_outputs(spark, f"/root/testdata/sf{sf}", 3, (10, 30, 100), ("uniform", "exponential")).collect() if r["shape"] == "exponential"}
    even = {r["k"]: r for r in experiments.by_outputs(spark, f"/root/testdata/sf{sf}", 3, (100,), ("uniform",)).collect()}
    assert got[10]["scanned"] < 40 and got[30]["scanned"] < 100 and got[100]["scanned"] < 260
    assert all(r["queue_peak"] < 45 for r in got.values())  # no search may wander through a whole input
    assert got[100]["scanned"] > even[100]["scanned"] and got[100]["queue_peak"] < even[100]["queue_peak"]  # more accesses, less space


def test_prefixes_are_ranges_of_a_layout(spark, small):
    source = RankedInput("o", spark.read.parquet(f"{small}/orders.parquet"), F.expr(W.cents("o_totalprice")), "o_orderkey")
    laid = PlacedTable.write(source, source.frame, 4)
    want = [tuple(r) for r in source.frame.orderBy(*source.order()).collect()]
    assert laid.rows == len(want) and laid.score_at(7) == want[7][0] and laid.read(laid.rows, laid.rows + 5).count() == 0
    for low, high in ((0, 3), (5, 700), (len(want) - 2, len(want))):
        assert sorted(map(tuple, laid.read(low, high).collect()), key=want.index) == want[low:high]
    plan = laid.read(5, 700)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(_number), GreaterThanOrEqual(_number," in plan and "LessThan(_number," in plan
    node = W.key_customer().build(spark, small)
    layouts = {x.name: PlacedTable.write(x, x.frame) for x in node.leaves}
    assert rounds(node, 9, layouts=layouts)[0].collect() == joins.join_then_sort(node, 9).collect()


def test_places_over_partitions(spark):
    df = spark.range(1000).selectExpr("id", "id % 7 AS s")
    rows, n = placed(df, [F.col("s").desc()], [F.col("id")], 5)
    got = sorted((tuple(r) for r in rows.select("place", "first", "dense", "s", "id").collect()))
    assert n == 1000 and [g[0] for g in got] == list(range(1000))
    assert [(g[3], g[4]) for g in got] == sorted(((i % 7, i) for i in range(1000)), key=lambda x: (-x[0], x[1]))
    assert all(g[2] == 6 - g[3] and got[g[1]][3] == g[3] and (g[1] == 0 or got[g[1] - 1][3] > g[3]) for g in got)
    assert placed(df.limit(0), [F.col("s")])[1] == 0


def test_policies_differ_in_what_they_look_at(spark, small):
    node = W.slices().build(spark, small)
    high = RankedNode("n", node.children, node.theta, M.weighted_sum([1, 5, 3]))
    from crestjoin.operators.kernel import Search

    first = {p: Search(high, order=p).queue[0][1].busy for p in ("fixed", "max_drop", "expected_drop")}
    assert first["fixed"] == 0 and first["max_drop"] == 1
    picky = Search(node, order="most_constrained", shares=lambda c: 0.01 if c.aliases == {"s2", "s3"} else 0.9)
    assert picky.queue[0][1].busy in (1, 2)


def test_size_of_the_database_hardly_matters(spark):
    r = {x["percent"]: x for x in experiments.by_size(spark, "/root/testdata/sf0.01", 3).collect()}
    assert r[100]["n_rows"] > 50 * r[1]["n_rows"] and r[100]["scanned"] < 2 * r[1]["scanned"]


def test_late_rows_are_dropped(spark, tmp_path):
    import time

    for i, hour in enumerate((0, 10, 11, 0, 30)):  # the second row of hour 0 comes after the watermark has passed it
        spark.createDataFrame([(i, hour * 3600)], "id long, s long").selectExpr("id", "timestamp_seconds(s) AS ts").coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
        time.sleep(1.1)  # files come in the order of their times
    stream = spark.readStream.schema("id long, ts timestamp").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(f"{tmp_path}/in")
    counts = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    q = counts.select(F.unix_seconds("w.start").alias("at"), "n").writeStream.format("memory").queryName("late").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    assert {r["at"]: r["n"] for r in spark.table("late").collect()} == {0: 1, 36000: 1, 39600: 1}


def test_measures_of_the_cluster(spark, small):
    m = spark_measures(spark, lambda: spark.read.parquet(f"{small}/lineitem.parquet").groupBy("l_partkey").count().collect())
    assert m["tasks"] > 0 and m["input_bytes"] > 0 and m["shuffle_write_bytes"] > 0 and m["seconds"] > 0


def test_epsilon_reached_is_reported(spark, small):
    result = Engine(spark).topk(W.turns().build(spark, small), 10, "approximate", epsilon=0.1, step=16)
    assert 0 <= result.measures.epsilon <= 0.1


def _layered(spark, n):
    rows = [(i % (n // 4), i // (n // 4), (i * 7919) % 1000) for i in range(n)]
    df = spark.createDataFrame(rows, "g int, d int, s int")
    inputs = [RankedInput(x, df.filter(f"d % 2 = {j}"), "s", ["g", "d"]) for j, x in enumerate("ab")]
    return RankedNode("n", inputs, C.same_group_above_near("a", "b", "g", "d", 1), M.weighted_sum([7, 3]))


def test_broadcast_is_bounded_and_whole(spark, monkeypatch):
    node = _layered(spark, 2400)
    want = joins.join_then_sort(node, 40).orderBy("rank").collect()
    sizes, plain = [], joins.joined
    monkeypatch.setattr(joins, "joined", lambda n, frames, bins=True: sizes.append(frames["b"].count()) or plain(n, frames, bins))
    for most in (32, 64, 100_000):
        sizes.clear()
        got = joins.broadcast_sweep(node, "b", 40, most=most, seed_rows=16)
        assert got.orderBy("rank").collect() == want
        assert max(sizes) <= max(2 * most, 40) or most == 100_000


def test_bounded_broadcasts_without_a_floor(spark):
    node = _layered(spark, 400)  # fewer combinations than asked for: all of them
    want = joins.join_then_sort(node, 5000).orderBy("rank").collect()
    assert len(want) < 5000 and joins.broadcast_sweep(node, "b", 5000, most=30, seed_rows=8).orderBy("rank").collect() == want


def test_nested_loop_compares_few_pairs(spark, monkeypatch):
    from datetime import datetime, timedelta

    start = datetime(2024, 1, 1)
    df = spark.createDataFrame([(i, start + timedelta(seconds=(i * 7919) % 86_400), (i * 31) % 5000) for i in range(6000)], "id int, t timestamp, s int")
    inputs = [RankedInput(x, df.filter(f"id % 2 = {j}"), "s", "id", ["t"]) for j, x in enumerate("ab")]
    node = RankedNode("n", inputs, [C.within_time("a.t", "b.t", 3600)], M.weighted_sum([7, 3]))
    want = joins.join_then_sort(node, 20).orderBy("rank").collect()
    pairs, plain = [], joins.joined
    monkeypatch.setattr(joins, "joined", lambda n, frames, bins=True: pairs.append(frames["a"].count() * frames["b"].count()) or plain(n, frames, bins))
    assert joins.broadcast_sweep(node, "b", 20, bins=False).orderBy("rank").collect() == want
    assert sum(pairs) < 3000 * 3000 // 10


def test_ranked_bands_source_reads_the_orders(spark, small, duck):
    df = catalog.QUERIES["ranked_bands_source"](spark, small)
    orders = spark.read.parquet(f"{small}/orders.parquet").count()
    got = sorted(map(tuple, df.collect()))
    assert len(got) == orders and {b for b, _, _ in got} == {0, 1, 2, 3}
    assert got == sorted(duck.sql(catalog.ORACLES["ranked_bands_source"]).fetchall())
