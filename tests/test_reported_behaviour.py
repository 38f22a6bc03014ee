"""What the method is reported to do, as counts on the given tables."""

import duckdb
import pytest
from pyspark.sql import functions as F

from isoband import catalogue
from isoband import workloads as W
from isoband.functions.scores import Linear
from isoband.operators import banded, baselines, measures
from isoband.sources import table

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_worked_example(spark, sf):
    rows = {r["key"]: r for r in banded.joined(*catalogue.example_sides(spark), Linear(1, 1), catalogue.BandPlan(1, 1, 5, 5)).collect()}
    assert [rows[k]["zone"] for k in (1, 2, 3, 4)] == [0, 6, 7, 8] and [rows[k]["produced_step"] for k in (1, 2, 3, 4)] == [0, 6, 6, 8]
    released = baselines.threshold_any_k(*catalogue.example_sides(spark), Linear(1, 1))
    assert tuple(measures.early_yield(released).first()) == (1, 3)
    assert baselines.queue_length(released).agg(F.max("n")).first()[0] == 3


@pytest.mark.parametrize("weights", [(1, 1), (10, 1)])
def test_counts_of_the_scaled_series(spark, sf, weights):
    """Inputs read for the first percent stay put when only the output grows; the buffers of `both` stay far below `inputs`."""
    golden = {("e1", 1): (6000, 29 if weights == (1, 1) else 91), ("e1", 16): (95824, 28 if weights == (1, 1) else 90), ("e2", 4): (6000, 29 if weights == (1, 1) else 91), ("e3", 4): (24000, 29 if weights == (1, 1) else 91)}
    peaks = {("e1", 1): (3077, 52), ("e1", 16): (48774, 752), ("e2", 4): (3077, 52), ("e3", 4): (12310, 208)}
    for (kind, m), (n, line) in golden.items():
        l, r = W.series(*W.WORKLOADS["w1"].sides(spark, sf), kind, m)
        plan = catalogue._plan(weights)
        both = banded.joined(l, r, Linear(*weights), plan).cache()
        curve = measures.progress(both)
        assert curve.agg(F.max("cum")).first()[0] == n
        assert measures.time_to_fraction(curve).where("percent = 1").first()["step"] == line
        if weights == (1, 1):
            inputs = banded.joined(l, r, Linear(*weights), plan, strategy="inputs")
            assert (measures.peak_resident(inputs).first()[0], measures.peak_resident(both).first()[0]) == peaks[kind, m]
        work = measures.sort_work(both).first()
        assert work["by_zone"] * 1.4 < work["full"]
        both.unpersist()


def test_skewed_weights_hurt_the_threshold_join(spark, sf):
    l, r = W.WORKLOADS["w1"].sides(spark, sf)
    early = {w: measures.early_yield(baselines.threshold_any_k(l, r, Linear(*w))).first()["early"] for w in W.WEIGHTS}
    assert early[10, 1] < early[1, 1]


@pytest.mark.parametrize("name", ["blk_w3", "pb_w2", "pi_w1_a10", "ri_w5", "trj_anyk_w3", "ttf_w1", "multiway_w6_weighted", "precise_rank_w1", "stream_pi_w1", "e2_m4", "asof_events", "sql_text", "recency_pref", "rb_w5", "pi_w3_a10", "min_score_w10", "monotone_product_w3", "grid_e3_m4_a10", "grid_trj_e1_m4", "trj_topk_w3", "until_floor_w1", "stream_sessions", "udaf_spread", "map_functions"])
def test_queries_equal_their_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    got = catalogue.queries()[name](spark, sf)
    columns = sorted(got.columns)
    want = con.execute(f"SELECT {', '.join(columns)} FROM ({catalogue.oracle_sql()[name]})").fetchall()
    assert sorted(map(repr, (tuple(r[c] for c in columns) for r in got.collect()))) == sorted(map(repr, want))


@pytest.mark.parametrize("name", ["theta_suppliers", "pivot_event_types"])
def test_whole_tables_equal_their_sql(spark, name):
    con, d = duckdb.connect(), "/root/testdata/sf0.01"
    for t in ("supplier", "customer", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{d}/{t}.parquet')")
    got = catalogue.queries()[name](spark, d)
    want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({catalogue.oracle_sql()[name]})").fetchall()
    rows = got.collect()
    assert sorted(map(tuple, rows)) == sorted(want) and len(want) > 90
    if name == "pivot_event_types":
        assert sum(sum(r[1:]) for r in rows) == table(spark, d, "events").count()


def test_every_query_has_a_callable_and_entry_runs(spark, sf):
    assert all(callable(f) for f in catalogue.queries().values()) and set(catalogue.oracle_sql()) <= set(catalogue.queries())
    rows = catalogue.entry(spark, sf).collect()
    assert [r["score"] for r in rows] == sorted((r["score"] for r in rows), reverse=True) and len(rows) == 6000


def test_replay_source_reads_steps_in_order(spark, sf, tmp_path):
    from isoband.plans import engine
    from isoband.sources import replay

    l, r = W.WORKLOADS["w3"].sides(spark, sf)
    result = engine.progressive_join(l, r, Linear(1, 1), p=10)
    result.to_table(str(tmp_path / "out"))
    replay.register(spark)
    back = spark.read.format("isoband").schema("key long, score long").load(str(tmp_path / "out")).collect()
    assert [x["score"] for x in back] == sorted((x["score"] for x in back), reverse=True) and len(back) == result.frame().count()
    for fmt in ("orc", "json", "csv"):
        replay.write(l.df, str(tmp_path / fmt), fmt)
        assert replay.read(spark, str(tmp_path / fmt), fmt, schema="key long, x long").exceptAll(l.df).isEmpty()
