"""The banded progressive join as one relation: band, zone and step columns of every match, for measures and checks.

The loop that delivers results is in ``plans.engine``. Strategy ``both`` matches the cells of a line when the line is reached (band_l + band_r = line); strategy
``inputs`` matches a row as soon as both bands are read (greatest(band_l, band_r) = step) and holds results back
in their zone. Either way zone b is released after line b; the last line releases the last two zones.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from isoband.functions.geometry import band, zone
from isoband.functions.scores import Linear
from isoband.operators.scored import Scored
from isoband.plans.planner import BandPlan

STRATEGIES = ("both", "inputs")


def _step(strategy: str) -> Column:
    if strategy not in STRATEGIES:
        raise ValueError(f"unknown strategy {strategy!r}; known: {STRATEGIES}")
    return F.col("band_l") + F.col("band_r") if strategy == "both" else F.greatest("band_l", "band_r")


def joined(l: Scored, r: Scored, score: Linear, plan: BandPlan, *, strategy: str = "both", local_join: str | None = None) -> DataFrame:
    """Matches with score, band_l, band_r, zone, produced_step, emit_step.

    local_join: ``merge``, ``shuffle_hash`` or ``broadcast`` forces the physical join; by default Spark chooses.
    """
    left, right = l.with_band(plan.p_l, "band_l").df, r.with_band(plan.p_r, "band_r").df
    if local_join:
        right = right.hint(local_join)
    return _stepped(left.join(right, list(l.keys)), l.pref, r.pref, score, plan, strategy)


def framed(pairs: DataFrame, score: Linear, plan: BandPlan, *, strategy: str = "both", x: str = "x", y: str = "y") -> DataFrame:
    """The columns of ``joined`` on matches that are there already."""
    return _stepped(pairs.withColumns({"band_l": band(F.col(x), plan.p_l), "band_r": band(F.col(y), plan.p_r)}), x, y, score, plan, strategy)


def _stepped(out: DataFrame, x: str, y: str, score: Linear, plan: BandPlan, strategy: str) -> DataFrame:
    out = out.withColumn("score", score.column(F.col(x), F.col(y)))
    out = out.withColumn("zone", zone(F.col("score"), plan.a, plan.b, plan.p_l, plan.p_r))
    return out.withColumn("produced_step", _step(strategy)).withColumn("emit_step", F.least(F.col("zone"), F.lit(plan.lines - 1)))


def dangling_free(l: Scored, r: Scored) -> tuple[Scored, Scored]:
    """Both sides without keys the other lacks (semi-joins): removes what only the input series inflates."""
    from dataclasses import replace

    return (
        replace(l, df=l.df.join(r.df.select(*r.keys).distinct(), list(l.keys), "left_semi")),
        replace(r, df=r.df.join(l.df.select(*l.keys).distinct(), list(r.keys), "left_semi")),
    )


def salted(l: Scored, r: Scored, heavy: DataFrame, parts: int) -> tuple[Scored, Scored]:
    """Heavy keys of the left side spread over ``parts`` salts, their right rows repeated; other keys get salt 0."""
    from dataclasses import replace

    mark = F.broadcast(heavy.select(*l.keys).withColumn("_heavy", F.lit(True)))
    left = l.df.join(mark, list(l.keys), "left").withColumn("salt", F.when(F.col("_heavy"), F.pmod(F.xxhash64(l.pref), F.lit(parts))).otherwise(0).cast("int")).drop("_heavy")
    right = r.df.join(mark, list(r.keys), "left").withColumn("salt", F.explode(F.when(F.col("_heavy"), F.sequence(F.lit(0), F.lit(parts - 1))).otherwise(F.array(F.lit(0))))).drop("_heavy")
    return replace(l, df=left, keys=(*l.keys, "salt")), replace(r, df=right, keys=(*r.keys, "salt"))
