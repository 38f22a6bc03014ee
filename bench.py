"""Headline runs, timed. One JSON line: {"metric", "value", "unit", "queries", "sf", ...}.

All methods start from the same scored sides, held in memory by the blocking and the threshold join and in the stored
layout by the banded variants (``store``: what writing it costs, once for all runs on a table). Every run goes to its end
through a sink that keeps nothing; the banded variants are timed as they deliver, batch by batch.

``progress`` holds (results so far, seconds) of each banded run; ``ratios`` puts times into the terms of the evaluation:
rivals over variants, sort and join apart, growth of each method from m = 1 to m = 16.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from isoband import catalogue  # noqa: E402
from isoband import workloads as W  # noqa: E402
from isoband.functions.scores import Linear  # noqa: E402
from isoband.operators import baselines, measures  # noqa: E402
from isoband.operators.scored import Scored  # noqa: E402
from isoband.plans import engine, layout  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
VARIANTS = {"pi": ("inputs", False), "pb": ("both", False), "ri": ("inputs", True), "rb": ("both", True)}
MULTIPLES = (1, 16)


def drain(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def drained_count(df) -> int:
    """Rows of a batch, counted on their way into nothing, with the order kept."""
    from pyspark.sql import Observation
    from pyspark.sql import functions as F

    seen = Observation()
    drain(df.observe(seen, F.count(F.lit(1)).alias("n")))
    return seen.get["n"]


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("isoband-bench").config("spark.driver.memory", "16g").config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    progress: dict[str, list] = {}
    ratios: dict[str, float] = {}

    def timed(name: str, work):
        began = time.perf_counter()
        out = work()
        seconds[name] = round(time.perf_counter() - began, 3)
        return out

    def run(name: str, l, r, weights, strategy: str, relaxed: bool) -> list[dict]:
        """One banded run to its end; planning (the sample of foreseen results) counts as its silent time."""
        plan = catalogue._plan(weights)
        goal = {"epsilon": W.EPSILON} if relaxed else {"p": (plan.p_l, plan.p_r)}
        began = time.perf_counter()
        result = engine.progressive_join(l, r, Linear(*weights), strategy=strategy, **goal)
        planning = int(1000 * (time.perf_counter() - began))
        log = [{**e, "wall_ms": e["wall_ms"] + planning} for e in result.progress(drained_count)]
        seconds[f"{name}_full"] = log[-1]["wall_ms"] / 1000
        for share in (1, 10):
            seconds[f"{name}_first_{share}pct"] = measures.time_to_share(log, share) / 1000
        seconds[f"{name}_silent"] = measures.silent_time(log) / 1000
        progress[name] = [(e["cum"], e["wall_ms"] / 1000) for e in log]
        return log

    # the first jobs of a session compile and warm up what all methods share
    warm = W.WORKLOADS["w3"].sides(spark, SF_DIR)
    drain(baselines.blocking(*warm, Linear(1, 1)))
    engine.progressive_join(*warm, Linear(1, 1), p=20).progress(drained_count)
    drain(baselines.threshold_any_k(*warm, Linear(1, 1)))

    sides = [Scored(s.df.persist(), s.keys, s.pref) for s in W.WORKLOADS["w1"].sides(spark, SF_DIR)]
    for s in sides:
        s.df.count()
    stored = timed("store_w1", lambda: [layout.store(s) for s in sides])
    for weights in W.WEIGHTS:
        tail, score = W.tail(weights), Linear(*weights)
        timed(f"blk_full{tail}", lambda: drain(baselines.blocking(*sides, score)))
        timed(f"blk_join{tail}", lambda: drain(sides[0].df.join(sides[1].df, "key").withColumn("score", score.column(sides[0].df.x, sides[1].df.y))))
        timed(f"trj_full{tail}", lambda: drain(baselines.delivery(baselines.threshold_any_k(*sides, score), sides[0].keys)))
        timed(f"trj_release{tail}", lambda: drain(baselines.threshold_any_k(*sides, score)))
        logs = {v: run(f"{v}{tail}", *stored, weights, *how) for v, how in VARIANTS.items()}
        best, relaxed = min(seconds[f"{v}{tail}_full"] for v in ("pb", "pi")), min(seconds[f"{v}{tail}_full"] for v in ("rb", "ri"))
        blk, trj = seconds[f"blk_full{tail}"], seconds[f"trj_full{tail}"]
        first = min(seconds[f"{v}{tail}_first_1pct"] for v in ("pb", "pi"))
        ratios |= {
            f"trj_over_precise{tail}": trj / best, f"trj_over_relaxed{tail}": trj / relaxed, f"blk_over_precise{tail}": blk / best, f"blk_over_relaxed{tail}": blk / relaxed,
            f"blk_over_first_1pct{tail}": blk / first, f"trj_over_first_1pct{tail}": trj / first,
            f"results_while_blk_is_silent{tail}": measures.results_by(logs["pb"], int(1000 * blk)),
            f"sort_pb_s{tail}": max(0.0, seconds[f"pb{tail}_full"] - seconds[f"rb{tail}_full"]), f"sort_blk_s{tail}": max(0.0, blk - seconds[f"blk_join{tail}"]),
        }
    for s in sides:
        s.df.unpersist()
    timed("trj_top100", lambda: baselines.threshold_top_k(*stored_scored(stored), Linear(1, 1), 100).collect())
    timed("spark_top100", lambda: baselines.top_k(*stored_scored(stored), Linear(1, 1), 100).collect())
    timed("pb_top100", lambda: engine.progressive_join(*stored, Linear(1, 1), p=W.PER_UNIT).take(100))

    for kind in W.SERIES:
        for m in MULTIPLES:
            plain = W.series(*W.WORKLOADS["w1"].sides(spark, SF_DIR), kind, m)
            l, r = timed(f"{kind}_m{m}_store", lambda: [layout.store(s) for s in plain])
            timed(f"{kind}_m{m}_blk", lambda: drain(baselines.blocking(*stored_scored((l, r)), Linear(1, 1))))
            for v in ("pb", "pi", "rb"):
                run(f"{kind}_m{m}_{v}", l, r, (1, 1), *VARIANTS[v])
    for kind in W.SERIES:
        for v, name in (("blk", "{}_m{}_blk"), *((v, "{}_m{}_" + v + "_full") for v in ("pb", "pi", "rb")), ("pb_first_1pct", "{}_m{}_pb_first_1pct")):
            ratios[f"{kind}_{v}_growth_1_16"] = seconds[name.format(kind, 16)] / seconds[name.format(kind, 1)]
    for name in ("multiway_w6", "peak_pb_w1", "ttf_w1"):
        timed(name, lambda name=name: drain(catalogue.queries()[name](spark, SF_DIR)))
    print(json.dumps({
        "metric": "isoband_headline_seconds", "value": round(sum(v for k, v in seconds.items() if "_first_" not in k and not k.endswith("_silent")), 3), "unit": "sec",
        "queries": {k: round(v, 3) for k, v in seconds.items()}, "ratios": {k: round(v, 2) for k, v in ratios.items()}, "progress": progress, "sf": SF_DIR.rsplit("sf", 1)[-1], "cpus": CPUS,
    }))
    spark.stop()


def stored_scored(stored) -> list[Scored]:
    """Stored sides as plain scored relations, for methods that read them whole."""
    return [Scored(s.df, s.keys, s.pref) for s in stored]


if __name__ == "__main__":
    main()
