"""What the banded join is compared with: blocking join-then-sort and threshold rank joins.

The threshold join reads its inputs row by row in falling preference and holds results in a queue until no
unread pair can beat them. Its loop does not distribute, but each step number is a closed form of ranks and
as-of counts, which are computed here for all results at once.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from isoband.functions.geometry import floor_div
from isoband.functions.scores import Linear
from isoband.operators.ranked_pairs import pairs_of, ranked_pairs
from isoband.operators.ranking import count_above, global_rank, running_count
from isoband.operators.scored import Scored
from isoband.plans.durable import cut

#: Cells of the score that are counted before ranking, and rows that one task ranks.
RANK_CELLS, RANK_ROWS = 1 << 16, 500_000


def blocking(l: Scored, r: Scored, score) -> DataFrame:
    """Join, then one full sort: keys, x, y, score in falling order; nothing comes out before the end."""
    out = l.df.join(r.df, list(l.keys)).withColumn("score", score.column(F.col(l.pref), F.col(r.pref)))
    return out.orderBy(F.desc("score"), *l.keys, F.desc(l.pref), F.desc(r.pref))


def ranked(frame: DataFrame, keys: tuple[str, ...], x: str = "x", y: str = "y") -> DataFrame:
    """``frame`` with its delivery position by score, ties by key and preferences."""
    return global_rank(frame, [F.desc("score"), *[F.col(k) for k in keys], F.desc(x), F.desc(y)], "rank")


def ranked_by_cells(frame: DataFrame, keys: tuple[str, ...], top: int, x: str = "x", y: str = "y", sides: tuple[Scored, Scored, Linear] | None = None) -> DataFrame:
    """As ``ranked`` for integer scores in 0..``top``, without storing the frame: scores are counted by cell first, so every
    task of the one exchange knows how many rows stand before its own. ``sides``: what ``frame`` joins and the score; where
    few rows have many matches, these are joined and sorted by ranges of the score instead of going through the exchange."""
    pairs = pairs_of(*sides) if sides else None
    if pairs is not None:
        return ranked_pairs(frame.sparkSession, pairs, keys[0], x, y)
    cell = F.call_function("div", (F.lit(top) - F.col("score")) * RANK_CELLS, F.lit(top + 1)).cast("int")
    cells = np.zeros(RANK_CELLS, dtype=np.int64)
    for at, n in frame.groupBy(cell.alias("at")).agg(F.count("*").alias("n")).collect():  # one row per cell
        cells[at] = n
    before = np.cumsum(cells) - cells
    bucket = before // RANK_ROWS
    first = np.r_[True, bucket[1:] != bucket[:-1]]
    bucket = np.cumsum(first) - 1
    listed = lambda values, kind: F.split(F.lit(",".join(map(str, values.tolist()))), ",").cast(f"array<{kind}>")
    dealt = frame.withColumn("_at", F.element_at(listed(bucket, "int"), cell + 1)).repartition(int(bucket[-1]) + 1, "_at")
    order = Window.partitionBy("_at").orderBy(F.desc("score"), *keys, F.desc(x), F.desc(y))
    return dealt.withColumn("rank", F.row_number().over(order) + F.element_at(listed(before[first], "bigint"), F.col("_at") + 1)).drop("_at")


def top_k(l: Scored, r: Scored, score, k: int) -> DataFrame:
    """Plain Spark control: a bounded heap per task, then one merge."""
    return blocking(l, r, score).limit(k)


def read_step(rank: Column, other: Column, left: bool) -> Column:
    """Step at which round robin (left first) reads row ``rank`` of a side when the other has ``other`` rows."""
    alternating = rank * 2 - 1 if left else rank * 2
    return F.when(rank <= other, alternating).otherwise(other + rank)


def threshold_any_k(
    l: Scored, r: Scored, score: Linear, *, tighten_on_exhaustion: bool = False, pull: str = "round_robin", sizes: tuple[int, int] | None = None,
) -> DataFrame:
    """Matches with score, gen_step (both rows read), emit_step (released) and early (released before the final drain).

    A result of score s is safe once the left side has been read down to x <= (s - B y0) / A and the right side
    to y <= (s - A x0) / B, with x0, y0 the best values. Results that are never safe drain one step after the
    last read. ``tighten_on_exhaustion`` drops a side's term once that side is read to its end.
    ``pull='bound'`` always reads the side whose term sets the bound. ``sizes``: rows of both sides where l and r are
    only their best rows; results that those cannot prove safe then count as not early.
    """
    left = cut(global_rank(l.df, [F.desc(l.pref), *[F.col(k) for k in l.keys]], "rank_l"))
    right = cut(global_rank(r.df, [F.desc(r.pref), *[F.col(k) for k in r.keys]], "rank_r"))
    ends = left.agg(F.count("*").alias("n_l"), F.max(l.pref).alias("x0")).crossJoin(right.agg(F.count("*").alias("n_r"), F.max(r.pref).alias("y0")))
    n_l, x0, n_r, y0 = ends.first()
    if n_l and n_r and sizes:
        n_l, n_r = sizes
    if not n_l or not n_r:
        empty = left.join(right, list(l.keys)).withColumn("score", F.lit(0).cast("long")).limit(0)
        return empty.withColumns({"gen_step": F.lit(0).cast("long"), "emit_step": F.lit(0).cast("long"), "early": F.lit(False)}).drop("rank_l", "rank_r")
    if pull == "bound":
        left, right = _pulled_by_bound(left, right, l, r, score, x0, y0)
    else:
        left = left.withColumn("step_l", read_step(F.col("rank_l"), F.lit(n_r), True))
        right = right.withColumn("step_r", read_step(F.col("rank_r"), F.lit(n_l), False))
    out = left.join(right, list(l.keys)).withColumn("score", score.column(F.col(l.pref), F.col(r.pref)))
    out = out.withColumn("gen_step", F.greatest("step_l", "step_r"))
    out = out.withColumn("_vl", floor_div(F.col("score") - score.b * y0, score.a)).withColumn("_vr", floor_div(F.col("score") - score.a * x0, score.b))
    out = cut(out)
    end = n_l + n_r
    for side, n, best, step, rank in ((left, n_l, x0, "step_l", "rank_l"), (right, n_r, y0, "step_r", "rank_r")):
        v, pref = ("_vl", l.pref) if side is left else ("_vr", r.pref)
        above = count_above(side, pref, out, v, "_above")
        at = side.select(F.col(rank).alias("_first"), F.col(step).alias(f"_safe{v}"))
        found = above.withColumn("_first", F.col("_above") + 1).join(at, "_first", "left").select(v, F.when(F.col(v) >= best, F.lit(0).cast("long")).otherwise(F.col(f"_safe{v}")).alias(f"_safe{v}"))
        out = out.join(found, v, "left")
    if tighten_on_exhaustion:
        last_l, last_r = left.agg(F.max("step_l")).first()[0], right.agg(F.max("step_r")).first()[0]
        safe_l = F.when(F.col("_safe_vl").isNull(), F.lit(last_l)).otherwise(F.least("_safe_vl", F.lit(last_l)))
        safe_r = F.when(F.col("_safe_vr").isNull(), F.lit(last_r)).otherwise(F.least("_safe_vr", F.lit(last_r)))
    else:
        safe_l, safe_r = F.col("_safe_vl"), F.col("_safe_vr")
    emit = F.when(safe_l.isNull() | safe_r.isNull(), F.lit(end + 1)).otherwise(F.greatest("gen_step", safe_l, safe_r))
    out = out.withColumn("emit_step", emit.cast("long")).withColumn("gen_step", F.col("gen_step").cast("long"))
    return out.withColumn("early", F.col("emit_step") <= end).drop("_vl", "_vr", "_safe_vl", "_safe_vr", "rank_l", "rank_r", "step_l", "step_r")


def _pulled_by_bound(left: DataFrame, right: DataFrame, l: Scored, r: Scored, score: Linear, x0: int, y0: int) -> tuple[DataFrame, DataFrame]:
    """Read order that always advances the side whose term sets the bound: merge by falling term, left first on ties.

    A side's next read is decided by the term of the row read before it, so row n sorts by the term of row n - 1.
    """
    def with_term(df: DataFrame, rank: str, pref: str, weight: int, base: int, side: int) -> DataFrame:
        before = df.select((F.col(rank) + 1).alias(rank), (F.col(pref) * weight + base).alias("_term"))
        return df.join(before, rank, "left").select(F.col(rank).alias("_rank"), F.lit(side).alias("_side"), F.coalesce("_term", F.lit((1 << 62) - side)).alias("_term"))

    both = with_term(left, "rank_l", l.pref, score.a, score.b * y0, 0).unionByName(with_term(right, "rank_r", r.pref, score.b, score.a * x0, 1))
    order = cut(global_rank(both, [F.desc("_term"), F.col("_side"), F.col("_rank")], "_step"))
    pick = lambda side, rank, step: order.where(F.col("_side") == side).select(F.col("_rank").alias(rank), F.col("_step").alias(step))
    return left.join(pick(0, "rank_l", "step_l"), "rank_l"), right.join(pick(1, "rank_r", "step_r"), "rank_r")


def threshold_top_k(l: Scored, r: Scored, score: Linear, k: int, *, depth: int | None = None) -> DataFrame:
    """The k best matches as the bounded form of the threshold join finds them: score, gen_step, emit_step, early.

    Both sides are read to a depth that doubles until k results are safe there, so nothing below is joined or kept.
    """
    n_l, n_r = l.df.count(), r.df.count()
    d = depth or max(4 * k, 64)
    while True:
        whole = d >= max(n_l, n_r)
        best = lambda s: s if whole else Scored(s.df.orderBy(F.desc(s.pref), *s.keys).limit(d), s.keys, s.pref)
        found = threshold_any_k(best(l), best(r), score, sizes=(n_l, n_r))
        # beyond what was read, no step is known
        known = found if whole else found.where(F.col("early") & (F.col("emit_step") <= min(d, n_l) + min(d, n_r)))
        first = cut(known.orderBy(F.desc("score"), "emit_step", "gen_step").limit(k))
        if whole or first.count() == k:
            return first
        d *= 2


def top_k_depth(first: DataFrame, k: int) -> DataFrame:
    """k, n, last_score, depth (rows read on both sides when the last of the k came out)."""
    return first.agg(F.lit(k).alias("k"), F.count("*").alias("n"), F.min("score").alias("last_score"), F.max("emit_step").alias("depth"))


def delivery(released: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """Position of each result in the delivery of the threshold join: by release step, then score."""
    return global_rank(released, [F.col("emit_step"), F.desc("score"), *[F.col(k) for k in keys], F.col("gen_step")], "position")


def queue_length(released: DataFrame) -> DataFrame:
    """step, n: results generated up to a step less those released before it, at every step where one changes."""
    moves = released.groupBy(F.col("gen_step").alias("step")).agg(F.count("*").alias("d")).unionByName(
        released.groupBy((F.col("emit_step") + 1).alias("step")).agg((-F.count("*")).alias("d"))
    ).groupBy("step").agg(F.sum("d").alias("d"))
    return running_count(moves, [F.col("step")], F.col("d"), "n").drop("d")


def threshold_summary(released: DataFrame) -> DataFrame:
    """measure, value (long): results, those released early, longest queue, and the steps of the first 1 % and 10 %."""
    released = cut(released.select("gen_step", "emit_step", "early"))
    curve = running_count(released.groupBy(F.col("emit_step").alias("step")).agg(F.count("*").alias("n")), [F.col("step")], F.col("n"), "cum")
    total = curve.agg(F.coalesce(F.max("cum"), F.lit(0)).alias("total"))
    marked = curve.crossJoin(F.broadcast(total)).withColumn("percent", F.explode(F.array(F.lit(1), F.lit(10))))
    first = marked.where(F.col("cum") * 100 >= F.col("total") * F.col("percent")).groupBy("percent").agg(F.min("step").alias("value"))
    out = released.agg(F.lit("results").alias("measure"), F.count("*").alias("value"))
    out = out.unionByName(released.agg(F.lit("early").alias("measure"), F.count_if("early").alias("value")))
    out = out.unionByName(queue_length(released).agg(F.lit("peak").alias("measure"), F.max("n").alias("value")))
    return out.unionByName(first.select(F.concat(F.lit("step_of_"), F.col("percent").cast("string")).alias("measure"), "value"))
