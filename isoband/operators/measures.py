"""Cost and accuracy measures over result frames with produced_step, emit_step, zone and score.

Summaries by line or zone have as many rows as the plan has, so their running totals may use one ordered window. A
threshold join has a step for each row read: its totals go through range-partitioned counts (``wide``).
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, band
from isoband.operators.ranking import running_count
from isoband.operators.scored import Scored
from isoband.plans.durable import checked, cut
from isoband.plans.planner import BandPlan


def progress(frame: DataFrame, step: str = "emit_step", *, wide: bool = False) -> DataFrame:
    """step, n, cum: results released at each step and so far. ``wide`` for frames with as many steps as rows."""
    n = frame.groupBy(F.col(step).cast("long").alias("step")).agg(F.count("*").alias("n"))
    return running_count(n, [F.col("step")], F.col("n"), "cum") if wide else n.withColumn("cum", _so_far("n"))


def _so_far(value: str):
    return F.sum(value).over(Window.orderBy("step").rowsBetween(Window.unboundedPreceding, 0))


def rows_read(l: Scored, r: Scored, plan: BandPlan) -> DataFrame:
    """step, rows: input rows in bands up to the step, both sides."""
    return rows_read_of(l.df.select(F.col(l.pref).alias("x"), F.lit(1).alias("n")), r.df.select(F.col(r.pref).alias("y"), F.lit(1).alias("n")), plan)


def rows_read_of(l: DataFrame, r: DataFrame, plan: BandPlan) -> DataFrame:
    """``rows_read`` from counts n by preference x or y."""
    at = lambda df, pref, p: df.groupBy(band(F.col(pref), p).cast("long").alias("step")).agg(F.sum("n").alias("n"))
    return rows_read_by_band(at(l, "x", plan.p_l), at(r, "y", plan.p_r), plan)


def rows_read_by_band(l: DataFrame, r: DataFrame, plan: BandPlan) -> DataFrame:
    """``rows_read`` from counts n by band, named step."""
    steps = l.sparkSession.range(plan.lines).select(F.col("id").alias("step"))
    n = l.unionByName(r).groupBy("step").agg(F.sum("n").alias("n"))
    filled = steps.join(n, "step", "left").select("step", F.coalesce("n", F.lit(0)).alias("n"))
    return filled.select("step", _so_far("n").alias("rows"))


def time_to_fraction(curve: DataFrame, percents: tuple[int, ...] = (1, 10)) -> DataFrame:
    """percent, step: the first step by which that share of all results is out."""
    total = curve.agg(F.max("cum").alias("total"))
    marked = curve.crossJoin(F.broadcast(total)).withColumn("percent", F.explode(F.array(*[F.lit(p) for p in percents])))
    return marked.where(F.col("cum") * 100 >= F.col("total") * F.col("percent")).groupBy("percent").agg(F.min("step").alias("step"))


def _held(frame: DataFrame) -> DataFrame:
    """step, held: produced up to the step less released before it."""
    moves = frame.groupBy(F.col("produced_step").cast("long").alias("step")).agg(F.count("*").alias("d")).unionByName(
        frame.groupBy((F.col("emit_step") + 1).cast("long").alias("step")).agg((-F.count("*")).alias("d"))
    ).groupBy("step").agg(F.sum("d").alias("d"))
    return moves.select("step", _so_far("d").alias("held"))


def peak_resident(frame: DataFrame) -> DataFrame:
    """peak: the most results that are produced and not yet released."""
    return _held(frame).agg(F.max("held").alias("peak"))


def live_zones(frame: DataFrame) -> DataFrame:
    """live: the most zones that hold results at once, from the first production in a zone to its release."""
    spans = frame.groupBy("zone", "emit_step").agg(F.min("produced_step").alias("a"))
    moves = spans.groupBy(F.col("a").cast("long").alias("step")).agg(F.count("*").alias("d")).unionByName(
        spans.groupBy((F.col("emit_step") + 1).cast("long").alias("step")).agg((-F.count("*")).alias("d"))
    ).groupBy("step").agg(F.sum("d").alias("d"))
    return moves.select(_so_far("d").alias("n")).agg(F.max("n").alias("live"))


def zone_sizes(frame: DataFrame) -> DataFrame:
    return frame.groupBy("zone").agg(F.count("*").alias("n"))


def sort_work(frame: DataFrame) -> DataFrame:
    """by_zone, full: comparisons of sorting each zone, and of sorting everything at once."""
    return sort_work_of(zone_sizes(frame))


def sort_work_of(zones: DataFrame) -> DataFrame:
    """``sort_work`` from the sizes n of the zones."""
    z = zones.agg(F.coalesce(F.sum(F.col("n") * F.log2("n")), F.lit(0.0)).alias("w"), F.coalesce(F.sum("n"), F.lit(0)).alias("t"))
    full = F.when(F.col("t") > 0, F.col("t") * F.log2(F.greatest("t", F.lit(1)))).otherwise(0.0)
    return z.select(F.round("w").cast("long").alias("by_zone"), F.round(full).cast("long").alias("full"))


def revisits(l: Scored, r: Scored, plan: BandPlan) -> DataFrame:
    """strategy, visits: row visits of cell-wise matching, and of symmetric insertion and probing."""
    n = l.df.agg(F.count("*").alias("n_l")).crossJoin(r.df.agg(F.count("*").alias("n_r")))
    rows = F.array(
        F.struct(F.lit("both").alias("strategy"), (F.col("n_l") * plan.p_r + F.col("n_r") * plan.p_l).alias("visits")),
        F.struct(F.lit("inputs").alias("strategy"), ((F.col("n_l") + F.col("n_r")) * 2).alias("visits")),
    )
    return n.select(F.inline(rows))


def order_error(frame: DataFrame) -> DataFrame:
    """worst: the largest score span inside a zone, the worst inversion that unordered release can show (fixed point)."""
    return frame.groupBy("zone").agg((F.max("score") - F.min("score")).alias("span")).agg(F.coalesce(F.max("span"), F.lit(0)).alias("worst"))


def delivered_error(delivered: DataFrame) -> DataFrame:
    """worst, inverted: largest rise of score after any delivered result, and the number of rising neighbours inside a
    part. ``delivered`` has step, part, row and score; parts are compared through their best scores only."""
    part = Window.partitionBy("step", "part").orderBy("row")
    later = F.max("score").over(part.rowsBetween(1, Window.unboundedFollowing))
    inside = delivered.select("step", "part", "score", later.alias("later"), (F.lead("score").over(part) > F.col("score")).alias("up"))
    tops = inside.groupBy("step", "part").agg(F.max("score").alias("top"))
    # one row for each task that delivered
    after = tops.withColumn("after", F.max("top").over(Window.orderBy("step", "part").rowsBetween(1, Window.unboundedFollowing))).drop("top")
    rise = F.greatest(F.coalesce("later", "score"), F.coalesce("after", "score")) - F.col("score")
    return inside.join(checked(after), ["step", "part"]).agg(F.coalesce(F.max(F.greatest(rise, F.lit(0))), F.lit(0)).alias("worst"), F.count_if("up").alias("inverted"))


def silent_time(log: list[dict]) -> int | None:
    """Milliseconds until the first results of a progress log."""
    return next((entry["wall_ms"] for entry in log if entry["n"]), None)


def results_by(log: list[dict], ms: int) -> int:
    """Results that a progress log shows at a time."""
    return max((entry["cum"] for entry in log if entry["wall_ms"] <= ms), default=0)


def time_to_share(log: list[dict], percent: int) -> int | None:
    """Milliseconds until that share of a log's results was out."""
    total = log[-1]["cum"] if log else 0
    return next((entry["wall_ms"] for entry in log if entry["cum"] * 100 >= total * percent), None)


def summary(frame: DataFrame, plan: BandPlan, l: Scored, r: Scored) -> DataFrame:
    """variant, measure, value (long): every counted measure of the blocking join and the four banded variants at once.

    The frame is read once, into counts by zone and steps; those have no more rows than the plan has steps.
    """
    return summary_of(frame, plan, rows_read(l, r, plan))


def summary_of(frame: DataFrame, plan: BandPlan, read: DataFrame) -> DataFrame:
    """``summary`` where the rows read by each step (step, rows) are known."""
    counts = frame.groupBy(F.col("zone").cast("long").alias("zone"), (F.col("band_l") + F.col("band_r")).cast("long").alias("b"), F.greatest("band_l", "band_r").cast("long").alias("i")).agg(F.count("*").alias("n"))
    counts = cut(counts)
    kinds = [counts.groupBy(F.col(kind).alias("at")).agg(F.sum("n").alias("n")).select(F.lit(kind).alias("kind"), "at", "n") for kind in ("zone", "b", "i")]
    return summary_of_counts(kinds[0].unionByName(kinds[1]).unionByName(kinds[2]), plan, read)


def summary_of_counts(counts: DataFrame, plan: BandPlan, read: DataFrame) -> DataFrame:
    """``summary`` from the number n of results in each zone (kind ``zone``), on each line (``b``) and in each step of the
    input-driven strategy (``i``); these three are all that the measures need."""
    of = lambda kind: counts.where(F.col("kind") == kind)
    zones = of("zone").select(F.col("at").alias("zone"), "n")
    emitted = zones.groupBy(F.least("zone", F.lit(plan.lines - 1).cast("long")).alias("step")).agg(F.sum("n").alias("n"))
    curve = emitted.withColumn("cum", _so_far("n"))
    first = time_to_fraction(curve).join(read, "step", "left")
    work = sort_work_of(zones)
    rows = [work.select(F.lit("blk").alias("variant"), F.lit("comparisons").alias("measure"), F.col("full").alias("value")), zones.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("value")).select(F.lit("all").alias("variant"), F.lit("results").alias("measure"), "value")]
    for variant, step in (("pi", "i"), ("pb", "b"), ("ri", "i"), ("rb", "b")):
        named = lambda df, measure, value, variant=variant: df.select(F.lit(variant).alias("variant"), measure.alias("measure"), F.col(value).cast("long").alias("value"))
        rows += [named(first, F.concat(F.lit("line_of_"), F.col("percent").cast("string")), "step"), named(first, F.concat(F.lit("rows_read_"), F.col("percent").cast("string")), "rows")]
        moves = of(step).select(F.col("at").alias("step"), F.col("n").alias("d")).unionByName(emitted.select((F.col("step") + 1).alias("step"), (-F.col("n")).alias("d")))
        held = moves.groupBy("step").agg(F.sum("d").alias("d")).select(_so_far("d").alias("held"))
        rows.append(named(held.agg(F.coalesce(F.max("held"), F.lit(0)).alias("held")), F.lit("peak"), "held"))
        rows.append(named(work, F.lit("comparisons"), "by_zone") if variant[0] == "p" else work.select(F.lit(variant).alias("variant"), F.lit("comparisons").alias("measure"), F.lit(0).cast("long").alias("value")))
    out = rows[0]
    for more in rows[1:]:
        out = out.unionByName(more)
    return out


def early_yield(released: DataFrame) -> DataFrame:
    """early, drained: results of a threshold join released before and after the inputs end."""
    return released.agg(F.count_if("early").alias("early"), F.count_if(~F.col("early")).alias("drained"))


def same_bag(a: DataFrame, b: DataFrame) -> bool:
    """Whether two frames hold the same rows, counted."""
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def first_region(l: Scored, r: Scored, plan: BandPlan, width: float | None = None) -> DataFrame:
    """n_l, n_r, n_o: rows and matches of the first region, whose bands are one width deep."""
    w = plan.width if width is None else width
    tl, tr = int((1 - w / plan.a) * SCALE), int((1 - w / plan.b) * SCALE)
    fl, fr = l.df.where(F.col(l.pref) > tl), r.df.where(F.col(r.pref) > tr)
    return fl.agg(F.count("*").alias("n_l")).crossJoin(fr.agg(F.count("*").alias("n_r"))).crossJoin(fl.join(fr, list(l.keys)).agg(F.count("*").alias("n_o")))


def ratios(metric: DataFrame, base: str, value: str = "value") -> DataFrame:
    """variant, ratio: the base variant's value over each variant's own."""
    b = metric.where(F.col("variant") == base).select(F.col(value).alias("_b"))
    return metric.crossJoin(F.broadcast(b)).select("variant", (F.col("_b") / F.col(value)).alias("ratio"))


def growth(metric: DataFrame, by: tuple[str, ...], m: str = "m", value: str = "value") -> DataFrame:
    """by, m, factor: each value over the value at m = 1."""
    one = metric.where(F.col(m) == 1).select(*by, F.col(value).alias("_one"))
    return metric.join(one, list(by)).select(*by, m, (F.col(value) / F.col("_one")).alias("factor"))


def timed(df: DataFrame) -> float:
    """Seconds to run a plan to its end without keeping the rows."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def breakdown(join_only: DataFrame, with_sort: DataFrame) -> dict[str, float]:
    """join_s and sort_s: the run without sorting, and what sorting adds."""
    j = timed(join_only)
    t = timed(with_sort)
    return {"join_s": j, "sort_s": max(0.0, t - j), "total_s": t}
