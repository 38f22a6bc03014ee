"""What larger tables bring out, on inputs small enough to check by hand or by brute force."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

from isoband import catalogue
from isoband import workloads as W
from isoband.functions.geometry import SCALE as S
from isoband.functions.geometry import band
from isoband.functions.scores import Linear
from isoband.operators import banded, baselines, measures, ranked_pairs, series_counts, threshold_counts
from isoband.operators.scored import Scored


def test_first_bands_follow_the_sql_at_size():
    """At 36 million lines the width is so small that its ninth decimal moves the number of bands."""
    sized = "g AS (SELECT 36000000::DOUBLE AS nl, 9000000::DOUBLE AS nr, 36000000::DOUBLE AS n)"
    head, rest = catalogue.PLAN_FIRST_SQL.split(", g AS ", 1)
    want = duckdb.sql(f"WITH RECURSIVE {sized},\nw AS {rest.split('w AS ', 1)[1]}").fetchall()
    assert sorted(catalogue.first_bands(36_000_000, 9_000_000, 36_000_000)) == sorted(want) == [(1, 1, 9001, 9001), (10, 1, 25210, 2521)]


def sides(spark, seed, n=80, m=50, keys=12, low=0):
    rng = random.Random(seed)
    value = lambda: rng.choice([0, 5000, S // 2, S - 7919, S, rng.randint(0, S)])
    make = lambda n, c: Scored(spark.createDataFrame([(rng.randrange(low, keys), value()) for _ in range(n)], f"key long, {c} long"), ("key",), c)
    return make(n, "x"), make(m, "y")


@pytest.mark.parametrize("kind", W.SERIES)
def test_copies_of_a_series_are_made_where_they_match(spark, kind):
    """The same matches and counts as with all copies shipped, also for negative keys; no copy goes through an exchange."""
    for low in (0, -40):
        l, r = sides(spark, 31 - low, low=low)
        a, b = W.series(l, r, kind, 4)
        pairs = W.series_pairs(l, r, kind, 4)
        assert measures.same_bag(pairs.select("key", "x", "y"), a.df.join(b.df, "key").select("key", "x", "y"))
        plan = catalogue._plan((10, 1))
        read = measures.rows_read_of(W.series_counts(l, kind, 4), W.series_counts(r, kind, 4), plan)
        assert measures.same_bag(measures.summary_of(banded.framed(pairs, Linear(10, 1), plan), plan, read), measures.summary(banded.joined(a, b, Linear(10, 1), plan), plan, a, b))


@pytest.mark.parametrize("name", ["e2_m64", "e3_m64", "grid_e2_m64", "grid_e3_m64", "e2_m64_a10", "e3_m64_a10", "grid_e2_m64_a10", "grid_e3_m64_a10"])
def test_series_ship_no_copies(spark, sf, name):
    """Rows written to exchanges stay near the rows of the tables, where 64 copies of both sides went before."""
    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup(name, name)
    catalogue.queries()[name](spark, sf).collect()
    stages = {s for j in tracker.getJobIdsForGroup(name) for s in tracker.getJobInfo(j).stageIds}
    store = spark.sparkContext._jsc.sc().statusStore()
    written = sum(store.lastStageAttempt(s).shuffleWriteRecords() for s in stages if tracker.getStageInfo(s))
    assert written < 60_000


@pytest.mark.parametrize("kind,low", [("e1", 0), ("e2", 0), ("e3", 0), ("e3", -40)])
def test_threshold_counts_equal_the_results_counted_one_by_one(spark, monkeypatch, kind, low):
    """Few ranges, tiny buckets and single pairs make every split and every carry happen; nothing is checkpointed."""
    from pyspark.sql import DataFrame

    l, r = sides(spark, 41 - low, low=low)
    want = {x["measure"]: x["value"] for x in baselines.threshold_summary(baselines.threshold_any_k(*W.series(l, r, kind, 3), Linear(2, 1))).collect()}
    monkeypatch.setattr(threshold_counts, "TASK_ROWS", 40)
    monkeypatch.setattr(threshold_counts, "PAIRS", 7)
    monkeypatch.setattr(DataFrame, "checkpoint", None)
    got = {x["measure"]: x["value"] for x in threshold_counts.series_summary(l, r, Linear(2, 1), kind, 3, ranges=4).collect()}
    assert got == want and 0 < got["early"] < got["results"]
    none = threshold_counts.series_summary(l, Scored(r.df.where("key > 99"), r.keys, r.pref), Linear(2, 1), kind, 3)
    assert {x["measure"]: x["value"] for x in none.collect()} == {"results": 0, "early": 0, "peak": None}


@pytest.mark.parametrize("name", ["grid_trj_e2_m64_a10", "grid_trj_e3_m16"])
def test_threshold_counts_ship_no_copies(spark, sf, name):
    """Neither copies of rows nor copies of counts go through exchanges, which 64 of each preference did in every pass."""
    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup(name, name)
    catalogue.queries()[name](spark, sf).collect()
    stages = {s for j in tracker.getJobIdsForGroup(name) for s in tracker.getJobInfo(j).stageIds}
    store = spark.sparkContext._jsc.sc().statusStore()
    records = [store.lastStageAttempt(s).shuffleWriteRecords() for s in stages if tracker.getStageInfo(s)]
    # sums by cell and range are as many as those, whatever the tables hold
    assert sum(n for n in records if n > threshold_counts.CELLS + 1) < 60_000 and sum(records) < 250_000, records


@pytest.mark.parametrize("weights", W.WEIGHTS)
def test_early_results_are_counted_without_them(spark, monkeypatch, weights):
    from pyspark.sql import DataFrame

    for seed, keys in ((51, 12), (52, 2)):
        l, r = sides(spark, seed, keys=keys)
        want = tuple(measures.early_yield(baselines.threshold_any_k(l, r, Linear(*weights))).first())
        with monkeypatch.context() as m:
            m.setattr(DataFrame, "checkpoint", None)
            assert tuple(threshold_counts.early_summary(l, r, Linear(*weights)).first()) == want and min(want) > 0
            none = Scored(r.df.where("key > 99"), r.keys, r.pref)
            assert tuple(threshold_counts.early_summary(l, none, Linear(*weights)).first()) == (0, 0)


@pytest.mark.parametrize("name", ["fig3_banded", "fig3_threshold", "plan_eps", "udtf_cells"])
def test_examples_read_a_table_and_equal_their_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("customer", "orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    got = catalogue.queries()[name](spark, sf)
    rel = con.sql(catalogue.oracle_sql()[name])
    assert sorted(map(tuple, got.select(*rel.columns).collect())) == sorted(rel.fetchall()) and set(got.columns) == set(rel.columns)
    scanned = got.inputFiles() if name != "fig3_threshold" else W.EXAMPLES["fig3"].sides(spark, sf)[0].df.inputFiles()
    assert any(f.endswith(".parquet") for f in scanned)


@pytest.mark.parametrize("weights", W.WEIGHTS)
def test_blocking_ranks_without_storing_results(spark, monkeypatch, weights):
    from pyspark.sql import DataFrame

    l, r = sides(spark, 61)
    want = baselines.ranked(baselines.blocking(l, r, Linear(*weights)), l.keys).select("key", "x", "y", "rank").collect()
    monkeypatch.setattr(baselines, "RANK_ROWS", 20)
    monkeypatch.setattr(DataFrame, "checkpoint", None)
    found = l.df.join(r.df, "key").withColumn("score", Linear(*weights).column(F.col("x"), F.col("y")))
    got = baselines.ranked_by_cells(found, l.keys, sum(weights) * S).select("key", "x", "y", "rank").collect()
    assert sorted(got) == sorted(want) and [x["rank"] for x in sorted(got, key=lambda x: x["rank"])] == list(range(1, len(want) + 1))


@pytest.mark.parametrize("kind,low,weights", [("e1", 0, (1, 1)), ("e2", 0, (10, 1)), ("e3", -40, (10, 1))])
def test_series_are_counted_by_zone_line_and_step(spark, monkeypatch, kind, low, weights):
    """The measures of a series from three short counts equal those of all its results, joined."""
    monkeypatch.setattr(threshold_counts, "TASK_ROWS", 40)
    monkeypatch.setattr(threshold_counts, "PAIRS", 7)
    l, r = sides(spark, 71 - low, low=low)
    plan, score = catalogue._plan(weights), Linear(*weights)
    read = measures.rows_read_by_band(W.series_bands(l, kind, 4, plan.p_l), W.series_bands(r, kind, 4, plan.p_r), plan)
    counts = series_counts.banded_counts(l, r, score, plan, kind, 4, 130)
    pairs = banded.framed(W.series_pairs(l, r, kind, 4), score, plan)
    want = measures.summary_of(pairs, plan, measures.rows_read_of(W.series_counts(l, kind, 4), W.series_counts(r, kind, 4), plan))
    assert sorted(measures.summary_of_counts(counts, plan, read).collect()) == sorted(want.collect())
    assert series_counts.banded_counts(l, Scored(r.df.where("key > 99"), r.keys, r.pref), score, plan, kind, 4, 130).isEmpty()
    for p in (3, 2000):
        want = W.series_counts(l, kind, 70).groupBy(band(F.col("x"), p).cast("long").alias("step")).agg(F.sum("n").alias("n"))
        assert sorted(W.series_bands(l, kind, 70, p).collect()) == sorted(want.collect())


def test_grid_ships_blocks_and_short_counts(spark):
    """Neither rows of the tables nor preferences nor cells of results go through exchanges one by one."""
    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup("grid", "grid")
    catalogue.queries()["grid_e2_m64_a10"](spark, "/root/testdata/sf0.1").collect()
    stages = {s for j in tracker.getJobIdsForGroup("grid") for s in tracker.getJobInfo(j).stageIds}
    store = spark.sparkContext._jsc.sc().statusStore()
    records = [store.lastStageAttempt(s).shuffleWriteRecords() for s in stages if tracker.getStageInfo(s)]
    # a task returns 6,600 numbers at most, and there are 750,000 rows
    assert sum(records) < 100_000, records


def test_preferences_are_counted_in_blocks_and_shuffles_go(spark):
    """Rare preferences leave a task as blocks, and shuffle files go with the execution that wrote them."""
    from isoband.plans.durable import shuffles_removed

    df = spark.range(20_000).select((F.col("id") * 7919 % 15_000).alias("pref"))
    spark.sparkContext.setJobGroup("prefs", "prefs")
    got = threshold_counts._by_pref(df).collect()
    twice = {i * 7919 % 15_000 for i in range(5000)}
    assert sorted(map(tuple, got)) == [(p, 2 if p in twice else 1) for p in range(15_000)]
    tracker, store = spark.sparkContext.statusTracker(), spark.sparkContext._jsc.sc().statusStore()
    stages = {s for j in tracker.getJobIdsForGroup("prefs") for s in tracker.getJobInfo(j).stageIds}
    assert 0 < sum(store.lastStageAttempt(s).shuffleWriteRecords() for s in stages if tracker.getStageInfo(s)) < 1000
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key)
    with shuffles_removed(spark):
        assert spark.conf.get(key) == "true"
    assert spark.conf.get(key) == before


@pytest.mark.parametrize("kind,low", [("e1", 0), ("e2", 0), ("e3", -40)])
def test_keys_are_dealt_in_shares(spark, monkeypatch, kind, low):
    """Exchanges of many rows follow each other: each has a share of the keys, and together they give the same counts."""
    l, r = sides(spark, 81 - low, low=low)
    plan, score = catalogue._plan((10, 1)), Linear(10, 1)
    wants = [sorted(series_counts.banded_counts(l, r, score, plan, kind, 4, 130).collect()), sorted(threshold_counts.series_summary(l, r, score, kind, 4).collect())]
    monkeypatch.setattr(threshold_counts, "SLICE_ROWS", 40)
    shares = threshold_counts.dealt(*threshold_counts.sides_of(l, r, kind, 4), 130)
    keys = [{int(k) for x in share.collect() for k in threshold_counts._unpack(bytes(x["rows"]))[0]} for share in shares]
    assert len(keys) == 4 and sum(map(bool, keys)) > 1 and sum(map(len, keys)) == len(set().union(*keys))
    assert [sorted(series_counts.banded_counts(l, r, score, plan, kind, 4, 130).collect()), sorted(threshold_counts.series_summary(l, r, score, kind, 4).collect())] == wants


@pytest.mark.parametrize("name", ["blk_w3", "blk_w3_a10"])
def test_many_matches_a_row_are_ranked_without_exchanging_them(spark, name):
    """600,000 results of 16,000 rows equal the SQL, and none of them goes through an exchange."""
    sf = "/root/testdata/sf0.1"
    con = duckdb.connect()
    for t in ("supplier", "customer"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    want = con.sql(f"SELECT * FROM ({catalogue.oracle_sql()[name]}) ORDER BY rank").fetchnumpy()
    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup(name, name)
    got = catalogue.queries()[name](spark, sf).toArrow().sort_by("rank")
    assert set(got.column_names) == set(want) and all((got[c].to_numpy() == want[c]).all() for c in want) and len(got) > 500_000
    stages = {s for j in tracker.getJobIdsForGroup(name) for s in tracker.getJobInfo(j).stageIds}
    store = spark.sparkContext._jsc.sc().statusStore()
    records = [store.lastStageAttempt(s).shuffleWriteRecords() for s in stages if tracker.getStageInfo(s)]
    assert sum(records) < 20_000, records


@pytest.mark.parametrize("score", [Linear(1, 1), Linear(10, 1), Linear(3, 2), Linear(10_000_000, 7)])
def test_ranges_of_scores_hold_every_match_once(spark, monkeypatch, score):
    """Tiny ranges, scores of more matches than a range, and sides of one preference each."""
    monkeypatch.setattr(ranked_pairs, "TIMES", 0)
    monkeypatch.setattr(ranked_pairs, "BATCH_ROWS", 7)
    monkeypatch.setattr(ranked_pairs, "RANGES", 3)
    one = lambda side: Scored(side.df.withColumn(side.pref, F.lit(S).cast("long")), side.keys, side.pref)
    for (l, r), size in ((sides(spark, 91, keys=3, low=-2), 20), (tuple(map(one, sides(spark, 92, keys=2))), 9), (sides(spark, 93, n=30, m=20), 1 << 19)):
        monkeypatch.setattr(ranked_pairs, "RANGE_ROWS", size)
        found = l.df.join(r.df, "key").withColumn("score", score.column(F.col("x"), F.col("y")))
        want = baselines.ranked(found, l.keys).select("key", "x", "y", "score", "rank").collect()
        got = baselines.ranked_by_cells(found, l.keys, (score.a + score.b) * S, sides=(l, r, score))
        assert got.columns == ["key", "x", "y", "score", "rank"] and sorted(got.collect()) == sorted(want) and want
        assert [x["rank"] for x in got.collect()] == list(range(1, len(want) + 1))


def test_sides_that_tasks_cannot_hold_or_do_not_match_go_through_the_exchange(spark, monkeypatch):
    l, r = sides(spark, 94, keys=2)
    assert ranked_pairs.pairs_of(l, r, Linear(1, 1)) is not None
    none = Scored(r.df.where("key > 99"), r.keys, r.pref)
    assert ranked_pairs.pairs_of(l, none, Linear(1, 1)) is None
    monkeypatch.setattr(ranked_pairs, "SIDE_ROWS", 100)
    assert ranked_pairs.pairs_of(l, r, Linear(1, 1)) is None
