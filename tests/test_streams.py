import pytest
from pyspark.sql import functions as F
from test_joins_against_brute_force import brute, sides

from isoband.functions.geometry import SCALE as S
from isoband.functions.scores import Linear
from isoband.plans import layout
from isoband.plans.planner import BandPlan
from isoband.streaming import band_stream, released, released_by_marks, symmetric_join
from isoband.streaming import events as E

PLAN = BandPlan(1, 1, 6, 6)


def start(spark, base, late="emit_unordered", per_trigger=1):
    left, right = (band_stream(spark, f"{base}/{s}", spark.read.parquet(f"{base}/{s}").schema, per_trigger) for s in "lr")
    matches = symmetric_join(left, right, ["key"], Linear(1, 1), PLAN)
    released_by_marks(matches, base, f"{base}/state", ["key"], PLAN, late=late).awaitTermination()
    return released(spark, base, matches.schema)


def write(spark, base, seed=31):
    l, r, L, R = sides(spark, seed=seed)
    layout.write_band_files(L, f"{base}/l", 6)
    layout.write_band_files(R, f"{base}/r", 6)
    return brute(l, r, lambda x, y: x + y)


def test_zones_come_out_in_order_as_bands_arrive(spark, tmp_path):
    base = str(tmp_path)
    want = write(spark, base)
    out = start(spark, base).orderBy("position").collect()
    assert [x["score"] for x in out] == want and [x["position"] for x in out] == list(range(1, len(want) + 1))
    assert len({x["step"] for x in out}) > 2 and not any(x["late"] for x in out)


def test_a_restarted_stream_goes_on_where_it_stood(spark, tmp_path):
    base = str(tmp_path)
    want = write(spark, base)
    files = {s: sorted((tmp_path / s).glob("part-*")) for s in "lr"}
    for s in "lr":
        (tmp_path / f"{s}_later").mkdir()
        for f in files[s][3:]:
            f.rename(tmp_path / f"{s}_later" / f.name)
    first = start(spark, base).orderBy("position").collect()
    assert 0 < len(first) < len(want) and [x["score"] for x in first] == want[: len(first)]
    for s in "lr":
        for f in files[s][3:]:
            (tmp_path / f"{s}_later" / f.name).rename(f)
    out = start(spark, base).orderBy("position").collect()
    assert [x["score"] for x in out] == want


@pytest.mark.parametrize("late", ["reject", "side_output", "emit_unordered"])
def test_late_rows_are_never_lost_unseen(spark, tmp_path, late):
    base = str(tmp_path)
    want = write(spark, base)
    assert start(spark, base, late).count() == len(want)
    # a row of the best band after all bands were closed
    spark.read.parquet(f"{base}/l").where("mark = -1").limit(1).select("key", F.lit(S).cast("long").alias("x"), F.lit(0).alias("band"), "mark", "band_ts").write.mode("append").parquet(f"{base}/l")
    out = start(spark, base, late)
    more = {"emit_unordered": lambda: out.where("late").count(), "side_output": lambda: spark.read.parquet(f"{base}/late").count(), "reject": lambda: spark.read.parquet(f"{base}/rejected").agg(F.sum("n")).first()[0]}[late]()
    assert more > 0 and out.where("NOT late").count() == len(want)
    assert [x["score"] for x in out.where("NOT late").orderBy("position").collect()] == want


def test_event_stream_operators(spark, tmp_path):
    at = lambda m: f"2024-01-01 00:{m:02d}:00"
    rows = [(1, 10, at(0), 1.0), (1, 10, at(0), 1.0), (2, 10, at(4), 5.0), (3, 20, at(9), 2.0), (4, 10, at(30), None), (5, 20, at(58), 7.0)]
    path = str(tmp_path / "events")
    spark.createDataFrame(rows, "event_id long, user_id long, ts string, value double").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.parquet(path)
    source = lambda: E.stream_of(spark, path, spark.read.parquet(path).schema)
    n = iter(range(100))

    def run(stream, mode="append"):
        k = next(n)
        E.run_to(stream, f"{tmp_path}/out{k}", f"{tmp_path}/state{k}", mode)
        return spark.read.parquet(f"{tmp_path}/out{k}").collect()

    tumbling = run(E.windowed(source(), "ts", "10 minutes"), "complete")
    assert sorted((r.start.minute, r.n) for r in tumbling) == [(0, 4), (30, 1), (50, 1)]
    sliding = run(E.windowed(source(), "ts", "10 minutes", "5 minutes"), "complete")
    assert sum(r.n for r in sliding) == 12
    sessions = run(E.sessions(source(), "ts", "5 minutes", "user_id"), "complete")
    assert sorted((r.user_id, r.n) for r in sessions) == [(10, 1), (10, 3), (20, 1), (20, 1)]
    assert sorted(r.event_id for r in run(E.once_within(source(), "ts", ["event_id"], "1 hour"))) == [1, 2, 3, 4, 5]
    names = spark.createDataFrame([(10, "a")], "user_id long, name string")
    assert sorted(str(r.name) for r in run(E.enriched(source(), names, ["user_id"]))) == ["None", "None", "a", "a", "a", "a"]
    assert {r.user_id: (r.n, r.best) for r in run(E.best_so_far(source(), "user_id", "value"), "update")} == {10: (4, 5.0), 20: (2, 7.0)}
