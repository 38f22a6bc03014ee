import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from isoband.functions import geometry as G
from isoband.functions.geometry import SCALE as S
from isoband.functions.scores import Linear, Max, Min, Monotone
from isoband.operators import banded, baselines, joins, measures, monotone, multiway
from isoband.operators.scored import Scored, scored_relation
from isoband.plans import engine, layout, planner
from isoband.plans.planner import BandPlan


def sides(spark, seed=1, n=60, m=40, keys=12, coarse=False):
    rng = random.Random(seed)
    value = (lambda: rng.choice([0, S // 4, S // 2, S])) if coarse else (lambda: rng.randint(0, S))
    l, r = [(rng.randrange(keys), value()) for _ in range(n)], [(rng.randrange(keys), value()) for _ in range(m)]
    make = lambda rows, c: Scored(spark.createDataFrame(rows, f"key long, {c} long"), ("key",), c)
    return l, r, make(l, "x"), make(r, "y")


def brute(l, r, score):
    return sorted((score(x, y) for k, x in l for j, y in r if k == j), reverse=True)


@pytest.mark.parametrize("strategy", ["both", "inputs"])
@pytest.mark.parametrize("weights", [(1, 1), (10, 1)])
def test_delivery_is_exactly_ordered_and_complete(spark, strategy, weights):
    l, r, L, R = sides(spark, coarse=weights == (10, 1))
    want = brute(l, r, lambda x, y: weights[0] * x + weights[1] * y)
    for how in ({"grouping": "geometric"}, {"grouping": "fixed", "group_size": 4, "stored": "adhoc"}, {}):
        result = engine.progressive_join(L, R, Linear(*weights), strategy=strategy, p=6, **how)
        assert [row["score"] for row in result.rows()] == want
        placed = result.positions().select("position", "score").orderBy("position").collect()
        assert [x["score"] for x in placed] == want and [x["position"] for x in placed] == list(range(1, len(want) + 1))


def test_a_wrong_order_shows_in_the_positions(spark):
    """Positions come from where rows came out, so a shuffled delivery is told from an ordered one."""
    l, r, L, R = sides(spark, seed=21)

    class Shuffled(engine.ProgressiveResult):
        def _released(self, df, z0, z1):
            return super()._released(df, z0, z1).repartition(3)

    good = engine.progressive_join(L, R, Linear(1, 1), p=6)
    bad = Shuffled(good.l, good.r, good.shape, good.strategy, good.precise, good.groups, good.weight)
    order = lambda result: [x["score"] for x in result.positions().orderBy("position").collect()]
    assert order(good) == brute(l, r, lambda x, y: x + y) != order(bad) and sorted(order(bad)) == sorted(order(good))
    assert tuple(measures.delivered_error(good.delivered()).first()) == (0, 0) and measures.delivered_error(bad.delivered()).first()["worst"] > 0


@pytest.mark.parametrize("strategy", ["both", "inputs"])
def test_batches_read_the_partitions_they_need(spark, strategy):
    _, _, L, R = sides(spark, seed=22, n=500, m=500, keys=60)
    L, R = layout.store(L, super_bands=16), layout.store(R, super_bands=16)
    result = engine.progressive_join(L, R, Linear(1, 1), p=50, strategy=strategy, grouping="fixed", group_size=20)
    assert len(result.groups) == 5
    if strategy == "both":
        for batch in result.batches():
            assert "PartitionFilters: [isnotnull(band_p" in batch.df._jdf.queryExecution().toString()
        # the last batch needs no row that scores too much by itself
        low, high = result.shape.window(80, result.shape.zones - 1)
        (x0, x1), _ = result.shape.limits(low, high)
        assert (x0, x1) == (0, G.SCALE * 2 - 80 * G.SCALE // 50) and L.between(x0, x1).df.count() == L.df.where(F.col("x") <= x1).count() < L.rows
    read = L.between(G.SCALE - 20 * G.SCALE // 50, None)
    assert read.df.count() == L.df.where(F.col("x") >= G.SCALE - 20 * G.SCALE // 50).count() < L.rows
    flipped = L.flipped().between(0, G.SCALE // 4)
    assert sorted(x["x"] for x in flipped.df.collect()) == sorted(G.SCALE - x["x"] for x in L.df.collect() if x["x"] >= G.SCALE - G.SCALE // 4)


def test_groups_follow_foreseen_rows():
    weight = np.r_[np.zeros(100), np.full(100, 50.0), np.zeros(50), np.full(150, 100.0)]
    groups = planner.groups_by_rows(weight, 399, 200, 4, 6000)
    assert [k for a, b in groups for k in range(a, b + 1)] == list(range(399))
    held = [weight[a : b + 1].sum() for a, b in groups]
    assert held[0] == 200 and max(held) <= 6100 and len(groups) < 9
    assert planner.groups_by_rows(np.zeros(10), 9, 100, 4, 1000) == [(0, 8)]


@pytest.mark.parametrize("strategy", ["both", "inputs"])
def test_relaxed_delivery_keeps_the_error_bound(spark, strategy):
    l, r, L, R = sides(spark, seed=3)
    result = engine.progressive_join(L, R, Linear(1, 1), strategy=strategy, epsilon=0.2, grouping="geometric")
    got = [row["score"] for row in result.rows()]
    assert sorted(got, reverse=True) == brute(l, r, lambda x, y: x + y)
    worst = max((max(got[i + 1 :], default=0) - s for i, s in enumerate(got)), default=0)
    assert worst <= 0.2 * S and measures.delivered_error(result.delivered()).first()["worst"] == max(worst, 0)


def test_take_stops_early_and_one_band_is_join_then_sort(spark):
    l, r, L, R = sides(spark, seed=4)
    want = brute(l, r, lambda x, y: x + y)
    result = engine.progressive_join(L, R, Linear(1, 1), p=20, grouping="geometric")
    assert [row["score"] for row in result.take(5)] == want[:5] and len(result.log) < len(result.groups)
    assert [row["score"] for row in engine.progressive_join(L, R, Linear(1, 1), p=1).rows()] == want
    for strategy in ("both", "inputs"):
        for epsilon in (None, 0.1):
            goal = {"epsilon": epsilon} if epsilon else {"p": 20}
            above = engine.progressive_join(L, R, Linear(1, 1), strategy=strategy, grouping="geometric", **goal)
            assert sorted((row["score"] for row in above.until(S)), reverse=True) == [s for s in want if s >= S]
    log = result.progress()
    assert log[-1]["cum"] == len(want) and measures.silent_time(log) <= measures.time_to_share(log, 1) <= measures.time_to_share(log, 100) <= log[-1]["wall_ms"]
    assert measures.results_by(log, log[-1]["wall_ms"]) == len(want) and measures.results_by(log, -1) == 0
    assert [row["score"] for row in baselines.blocking(L, R, Linear(1, 1)).collect()] == want


def test_negative_weight_min_max_and_one_sided(spark):
    l, r, L, R = sides(spark, seed=5)
    for strategy in ("both", "inputs"):
        how = {"strategy": strategy, "grouping": "fixed", "group_size": 2}
        got = [row["score"] for row in engine.progressive_join(L, R, Linear(-1, 2), p=5, **how).rows()]
        assert got == brute(l, r, lambda x, y: 2 * y - x)
        assert [row["score"] for row in engine.progressive_join(L, R, Linear(-1, 2), p=5, **how).until(S // 2)] == [s for s in got if s >= S // 2]
        small = engine.progressive_join(L, R, Min(), p=5, **how)
        assert [row["score"] for row in small.rows()] == brute(l, r, min) and [row["score"] for row in small.take(7)] == brute(l, r, min)[:7]
        assert [row["score"] for row in small.until(S // 3)] == [s for s in brute(l, r, min) if s >= S // 3]
    with pytest.warns(UserWarning):
        assert [row["score"] for row in engine.progressive_join(L, R, Max()).rows()] == brute(l, r, max)
    for weights, score in (((0, 3), lambda x, y: 3 * y), ((2, 0), lambda x, y: 2 * x)):
        one = engine.progressive_join(L, R, Linear(*weights), p=7, grouping="fixed", group_size=2)
        assert [row["score"] for row in one.rows()] == brute(l, r, score) and [row["score"] for row in one.take(9)] == brute(l, r, score)[:9]


def test_monotone_release_is_safe(spark):
    l, r, L, R = sides(spark, seed=6)
    product = Monotone(lambda x, y: x * y, lambda x, y: x * y)
    rows = monotone.frame(L, R, product, 5, 4).orderBy("emit_step", F.desc("score")).collect()
    got = [row["score"] for row in rows]
    want = sorted(((x / S) * (y / S) for k, x in l for j, y in r if k == j), reverse=True)
    assert got == want
    cells = {(i, j): (k, bound) for k, (i, j, bound) in enumerate(monotone.cell_order(product, 5, 4))}
    floors = [bound for _, bound in cells.values()]
    for row in rows:
        k = cells[row["band_l"], row["band_r"]][0]
        assert row["produced_step"] == k and row["emit_step"] == max(k, next(n for n, f in enumerate(floors) if row["score"] >= f))
    whole = engine.progressive_join(L, R, product, p=(5, 4), grouping="fixed", group_size=6)
    assert [row["score"] for row in whole.rows()] == want and [row["score"] for row in whole.until(0.4)] == [s for s in want if s >= 0.4]


def queue_simulation(l, r, a, b):
    l, r = sorted(l, key=lambda t: (-t[1], t[0])), sorted(r, key=lambda t: (-t[1], t[0]))
    x0, y0 = l[0][1], r[0][1]
    seen_l, seen_r, queue, out, x_last, y_last, step = [], [], [], [], x0, y0, 0
    i = j = 0
    while i < len(l) or j < len(r):
        step += 1
        if i < len(l) and (i <= j or j >= len(r)):
            k, v = l[i]
            i, x_last = i + 1, v
            seen_l.append((k, v))
            queue += [(a * v + b * y, step) for q, y in seen_r if q == k]
        else:
            k, v = r[j]
            j, y_last = j + 1, v
            seen_r.append((k, v))
            queue += [(a * x + b * v, step) for q, x in seen_l if q == k]
        bound = max(a * x0 + b * y_last, a * x_last + b * y0)
        out += [(s, g, step) for s, g in queue if s >= bound]
        queue = [(s, g) for s, g in queue if s < bound]
    return sorted(out + [(s, g, step + 1) for s, g in queue])


@pytest.mark.parametrize("seed,n,m,coarse", [(7, 30, 30, False), (8, 10, 25, True), (9, 25, 8, True)])
def test_threshold_join_equals_a_queue(spark, seed, n, m, coarse):
    l, r, L, R = sides(spark, seed=seed, n=n, m=m, keys=6, coarse=coarse)
    got = baselines.threshold_any_k(L, R, Linear(2, 1)).select("score", "gen_step", "emit_step").collect()
    assert sorted(tuple(x) for x in got) == queue_simulation(l, r, 2, 1)
    pulled = baselines.threshold_any_k(L, R, Linear(2, 1), pull="bound").select("score", "emit_step").orderBy("emit_step", F.desc("score")).collect()
    assert [x[0] for x in pulled] == brute(l, r, lambda x, y: 2 * x + y)
    for k in (1, 3, 1000):
        top = baselines.threshold_top_k(L, R, Linear(2, 1), k, depth=2).select("score", "gen_step", "emit_step").collect()
        every = sorted(queue_simulation(l, r, 2, 1), key=lambda t: (-t[0], t[2], t[1]))
        assert sorted(x[0] for x in top) == sorted(t[0] for t in every[:k]) and (k > 3 or max(x[2] for x in top) <= len(l) + len(r) + 1)
    tight = baselines.threshold_any_k(L, R, Linear(2, 1), tighten_on_exhaustion=True).agg(F.sum("emit_step")).first()[0]
    assert (tight or 0) <= sum(x[2] for x in got)


def test_three_way_tree(spark):
    rng = random.Random(2)
    a = [(k, rng.randint(0, S)) for k in range(8)]
    b = [(rng.randrange(8), o, rng.randint(0, S)) for o in range(20)]
    c = [(rng.randrange(20), rng.randint(0, S)) for _ in range(50)]
    A = Scored(spark.createDataFrame(a, "ck long, pref long"), ("ck",), "pref")
    B = Scored(spark.createDataFrame(b, "ck long, ok long, pref long"), ("ck", "ok"), "pref")
    C = Scored(spark.createDataFrame(c, "ok long, pref long"), ("ok",), "pref")
    tree = lambda: multiway.join(multiway.join(multiway.leaf(A, 1), multiway.leaf(B, 2)), multiway.leaf(C, 3))
    want = sorted((x + 2 * y + 3 * z for k, x in a for q, o, y in b for p, z in c if k == q and o == p), reverse=True)
    whole = multiway.run(tree(), 4)
    assert [row["score"] for row in whole.rows()] == want
    cut_up = lambda: multiway.TreeResult(tree(), 4, True, planner.line_groups(24, "fixed", 5), whole.weight)
    assert [row["score"] for row in cut_up().rows()] == want and [row["score"] for row in cut_up().take(4)] == want[:4]
    assert [row["score"] for row in cut_up().until(3 * S)] == [s for s in want if s >= 3 * S]
    assert [x["score"] for x in cut_up().positions().orderBy("position").collect()] == want
    assert sorted((row["raw"] for row in multiway.frame(tree(), 4).collect()), reverse=True) == want


def test_input_contract(spark):
    rows = [(1, 1.0), (None, 2.0), (2, None), (3, float("nan")), (4, float("inf")), (5, 3.0), (5, 3.0)]
    s = scored_relation(spark.createDataFrame(rows, "k long, v double"), {"key": "k"}, "v")
    assert sorted((r.key, r.x) for r in s.df.collect()) == [(1, 0), (5, S), (5, S)]
    flat = scored_relation(spark.createDataFrame([(1, 7.0), (2, 7.0)], "k long, v double"), {"key": "k"}, "v")
    assert {r.x for r in flat.df.collect()} == {S}
    up = scored_relation(spark.createDataFrame([(1, 0.0), (2, 4.0)], "k long, v double"), {"key": "k"}, "v", direction="asc", payload=("v",))
    assert {(r.key, r.x, r.payload.v) for r in up.df.collect()} == {(1, S, 0.0), (2, 0, 4.0)}
    empty = Scored(s.df.where("key < 0"), ("key",), "x")
    other = Scored(s.df.withColumnRenamed("x", "y"), ("key",), "y")
    assert list(engine.progressive_join(empty, other, Linear(1, 1), p=3).rows()) == []
    assert baselines.threshold_any_k(empty, other, Linear(1, 1)).count() == 0


def test_measures_on_a_small_frame(spark):
    _, _, L, R = sides(spark, seed=11)
    plan = BandPlan(1, 1, 8, 8)
    both, inputs = (banded.joined(L, R, Linear(1, 1), plan, strategy=s).cache() for s in ("both", "inputs"))
    n = both.count()
    assert measures.progress(both).agg(F.max("cum")).first()[0] == n
    assert measures.live_zones(both).first()[0] <= 2 and measures.live_zones(inputs).first()[0] <= plan.lines + 1
    assert measures.peak_resident(both).first()[0] <= measures.peak_resident(inputs).first()[0] <= n
    work = measures.sort_work(both).first()
    assert work["by_zone"] <= work["full"] == round(n * math.log2(n))
    assert measures.order_error(both).first()[0] <= S // 8
    assert measures.same_bag(both.select("key", "score"), inputs.select("key", "score"))
    totals = {(r["variant"], r["measure"]): r["value"] for r in measures.summary(both, plan, L, R).collect()}
    assert totals["all", "results"] == n and totals["blk", "comparisons"] == work["full"] and totals["pb", "comparisons"] == work["by_zone"] and totals["ri", "comparisons"] == 0
    assert (totals["pb", "peak"], totals["pi", "peak"]) == (measures.peak_resident(both).first()[0], measures.peak_resident(inputs).first()[0])
    metric = spark.createDataFrame([("blk", 4.0), ("pb", 2.0)], "variant string, value double")
    assert {r["variant"]: r["ratio"] for r in measures.ratios(metric, "blk").collect()} == {"blk": 1.0, "pb": 2.0}
    assert set(measures.breakdown(both, both.orderBy("score"))) == {"join_s", "sort_s", "total_s"}
    metric = spark.createDataFrame([("a", 1, 2.0), ("a", 4, 6.0)], "variant string, m int, value double")
    assert measures.growth(metric, ("variant",)).where("m = 4").first()["factor"] == 3.0
    assert {r["strategy"]: r["visits"] for r in measures.revisits(L, R, plan).collect()} == {"both": 60 * 8 + 40 * 8, "inputs": 200}


def test_salting_semi_joins_and_predicates_keep_the_result(spark):
    l, r, L, R = sides(spark, seed=12, keys=5)
    want = brute(l, r, lambda x, y: x + y)
    heavy = planner.skewed_keys(L, 0.2)
    SL, SR = banded.salted(L, R, heavy, 3)
    out = SL.df.join(SR.df, list(SL.keys)).select((F.col("x") + F.col("y")).alias("s")).collect()
    assert sorted((x.s for x in out), reverse=True) == want
    for strategy in ("both", "inputs"):
        spread = engine.progressive_join(L, R, Linear(1, 1), p=6, strategy=strategy, salt=True, grouping="fixed", group_size=4)
        assert spread.heavy.count() == len({k for k, _ in l}) and [row["score"] for row in spread.rows()] == want
    DL, DR = banded.dangling_free(L, R)
    assert sorted((x.s for x in DL.df.join(DR.df, "key").select((F.col("x") + F.col("y")).alias("s")).collect()), reverse=True) == want
    assert tuple(planner.selectivity(L, R).first()) == (60, 40, len(want))


def test_stored_layout_prunes_and_needs_no_exchange(spark):
    _, _, L, R = sides(spark, seed=13, n=400, m=300)
    layout.write_banded(L, "isoband_l", super_bands=10, buckets=4)
    layout.write_banded(R, "isoband_r", super_bands=10, buckets=4)
    l = layout.read_bands(spark, "isoband_l", ("key",), "x", p=20, up_to=3, super_bands=10)
    r = layout.read_bands(spark, "isoband_r", ("key",), "y", p=20, up_to=3, super_bands=10)
    joined = l.df.hint("merge").join(r.df, "key")
    plan = joined._jdf.queryExecution().toString()
    assert "Exchange" not in plan.split("== Physical Plan ==")[1] and "PartitionFilters: [isnotnull(band_p" in plan
    assert l.df.count() == L.df.where(F.col("x") >= S - 4 * S // 20).count()
    bucketed = [layout.Bucketed(spark, f"isoband_{t}", ("key",), c, 10) for t, c in (("l", "x"), ("r", "y"))]
    result = engine.progressive_join(*bucketed, Linear(1, 1), p=20, grouping="fixed", group_size=13, local_join="merge")
    assert [row["score"] for row in result.rows()] == [row["score"] for row in baselines.blocking(L, R, Linear(1, 1)).collect()]
    plan = next(result.batches()).df._jdf.queryExecution().toString().split("== Physical Plan ==")[1]
    assert plan.count("Exchange") == 1 and "PartitionFilters: [isnotnull(band_p" in plan


def test_as_of_range_and_interval_joins(spark):
    left = spark.createDataFrame([(1, 5, "a"), (1, 1, "b"), (2, 9, "c")], "k int, t int, name string")
    right = spark.createDataFrame([(1, 2, 20), (1, 5, 50), (2, 10, 100)], "k int, s int, v int")
    got = {r.name: r.v for r in joins.as_of(left, right, ["k"], "t", "s", ["v"]).collect()}
    assert got == {"a": 50, "b": None, "c": None}
    points = spark.createDataFrame([(0.0,), (4.9,), (5.0,), (12.0,)], "p double")
    ranges = spark.createDataFrame([("x", 0.0, 5.0), ("y", 4.0, 13.0)], "n string, lo double, hi double")
    assert sorted((r.p, r.n) for r in joins.range_join(points, F.col("p"), ranges, "lo", "hi", 3.0).collect()) == [(0.0, "x"), (4.9, "x"), (4.9, "y"), (5.0, "y"), (12.0, "y")]
    spans = spark.createDataFrame([(1, 0, 3), (2, 3, 9)], "id int, a int, z int")
    at = spark.createDataFrame([(3,), (9,), (10,)], "at int")
    assert sorted((r["at"], r.id) for r in joins.interval_join(at, "at", spans, "a", "z", 4).collect()) == [(3, 1), (3, 2), (9, 2)]


def test_planner_from_a_response_time_alone(spark, monkeypatch):
    """``t_first`` by itself: costs are timed, sizes sampled; a shorter time asks for narrower bands."""
    _, _, L, R = sides(spark, seed=14, n=300, m=300, keys=20)
    monkeypatch.setitem(planner._measured_costs, spark.sparkContext.applicationId, (1e-3, 1e-3, 1e-5))
    fast, slow = (engine.progressive_join(L, R, Linear(1, 1), t_first=t) for t in (0.05, 0.4))
    assert fast.shape.plan.p_l > slow.shape.plan.p_l >= 1
    rho = fast.shape.plan.width
    n = planner.sampled_estimates(L, R, Linear(1, 1), 1.0, per_mille=1000).first()
    assert tuple(n) == (300.0, 300.0, float(L.df.join(R.df, "key").count()))
    assert planner.first_cost(rho, (1e-3, 1e-3, 1e-5), n["n_o"] / 90_000, 300, 300, 1, 1, 1) <= 0.05
    region = measures.first_region(L, R, fast.shape.plan).first()
    assert region["n_l"] == L.df.where(F.col("x") > int((1 - rho) * S)).count()
    both = engine.progressive_join(L, R, Linear(1, 1), t_first=0.4, epsilon=0.1)
    assert both.shape.plan.width <= 0.05 + 1e-9 and not both.precise


def test_calibration_gives_positive_costs(spark):
    assert all(b > 0 for b in planner.calibrate(spark, sizes=(500, 2000)))


def test_strategy_that_moves_fewer_rows(spark):
    assert planner.pick_strategy(1_000_000, 1_000_000, 1_000, 6) == "inputs"
    assert planner.pick_strategy(1_000, 1_000, 1_000_000, 6) == "both"
    assert planner.rows_moved("both", 10, 20, 5, 3) == 90 and planner.rows_moved("inputs", 10, 20, 5, 3) == 70
    l, r, L, R = sides(spark, seed=15)
    got = [row["score"] for row in engine.progressive_join(L, R, Linear(1, 1), p=8, strategy="auto", grouping="geometric").rows()]
    assert got == brute(l, r, lambda x, y: x + y)
