"""Choosing the number of bands, the traversal strategy and the groups of lines."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass
from fractions import Fraction

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, band, n_lines
from isoband.functions.scores import Linear
from isoband.operators.scored import Scored


@dataclass(frozen=True)
class BandPlan:
    """Bands per side of a linear score; both sides have equal score width."""

    a: int
    b: int
    p_l: int
    p_r: int

    @property
    def lines(self) -> int:
        return n_lines(self.p_l, self.p_r)

    @property
    def zones(self) -> int:
        return self.p_l + self.p_r

    @property
    def width(self) -> float:
        """Score width of a band."""
        return self.a / self.p_l


def balanced(a: int, b: int, rho: float) -> BandPlan:
    """Integers p_l : p_r = a : b with bands at most ``rho`` wide."""
    g = math.gcd(a, b)
    ra, rb = a // g, b // g
    t = max(1, math.ceil(Fraction(a) / ra / Fraction(rho).limit_denominator(10**9)))
    return BandPlan(a, b, ra * t, rb * t)


def bands_for_epsilon(a: int, b: int, epsilon: float, tight: bool = False) -> BandPlan:
    """Bands that keep the order error within ``epsilon``: half of it wide, since the cells of one line span two widths.
    ``tight`` uses the zone width alone, which also satisfies the definition with half the bands."""
    return balanced(a, b, epsilon if tight else epsilon / 2)


def first_cost(rho: float, beta: tuple[float, float, float], gamma: float, n_l: float, n_r: float, a: float, b: float, alpha: int) -> float:
    """Predicted time until the first region is delivered: read and match its rows, sort its results if precise."""
    rows_l, rows_r = rho * n_l / a, rho * n_r / b
    results = gamma * rows_l * rows_r
    return beta[0] * rows_l + beta[1] * rows_r + alpha * beta[2] * results * math.log2(max(results, 1.0))


def rho_for_first(t_first: float, beta: tuple[float, float, float], gamma: float, n_l: float, n_r: float, a: float, b: float, alpha: int) -> float:
    """The widest band whose first region is predicted within ``t_first``; capped at the smaller weight."""
    low, high = 0.0, float(min(a, b))
    if first_cost(high, beta, gamma, n_l, n_r, a, b, alpha) <= t_first:
        return high
    for _ in range(80):
        mid = (low + high) / 2
        low, high = (mid, high) if first_cost(mid, beta, gamma, n_l, n_r, a, b, alpha) <= t_first else (low, mid)
    return low


def choose(
    score: Linear, *, epsilon: float | None = None, t_first: float | None = None, beta=None, gamma: float | None = None, n_l: float | None = None, n_r: float | None = None,
    p: int | tuple[int, int] | None = None, default_rho: float = 0.005,
) -> BandPlan:
    """Combine the goals: given bands, else the narrower of what the error bound and the first response ask for."""
    a, b = score.a, score.b
    if p is not None:
        p_l, p_r = p if isinstance(p, tuple) else (p * a // math.gcd(a, b), p * b // math.gcd(a, b))
        if a * p_r != b * p_l:
            raise ValueError("bands of the two sides must have equal score width: a / p_l = b / p_r")
        return BandPlan(a, b, p_l, p_r)
    rho = [default_rho] if epsilon is None and t_first is None else []
    rho += [epsilon / 2] if epsilon is not None else []
    if t_first is not None:
        rho.append(rho_for_first(t_first, beta, gamma, n_l, n_r, a, b, 0 if epsilon is not None else 1))
    return balanced(a, b, min(rho))


def line_groups(lines: int, grouping: str = "geometric", size: int = 1) -> list[tuple[int, int]]:
    """Ranges of lines that one batch covers. Geometric: 1, 1, 2, 4, ...; fixed: ``size`` each; all: one batch."""
    if grouping == "all":
        return [(0, lines - 1)]
    out, at, step = [], 0, size
    while at < lines:
        out.append((at, min(at + step, lines) - 1))
        at += step
        if grouping == "geometric" and len(out) > 1:
            step *= 2
    return out


def selectivity(l: Scored, r: Scored) -> DataFrame:
    """n_l, n_r, n_results: sizes and the number of matches, from per-key counts."""
    counts = l.df.groupBy(*l.keys).agg(F.count("*").alias("_cl")).join(r.df.groupBy(*r.keys).agg(F.count("*").alias("_cr")), list(l.keys))
    n = counts.agg(F.coalesce(F.sum(F.col("_cl") * F.col("_cr")), F.lit(0)).alias("n_results"))
    return l.df.agg(F.count("*").alias("n_l")).crossJoin(r.df.agg(F.count("*").alias("n_r"))).crossJoin(n)


def sampled_estimates(l, r, score: Linear, rho: float, per_mille: int = 10) -> DataFrame:
    """First-region sizes n_l, n_r, n_o from a sample of keys (the same keys on both sides), scaled up."""
    pick = lambda s: s.df.where(F.pmod(F.xxhash64(*s.keys), F.lit(1000)) < per_mille)
    up = 1000.0 / per_mille
    least = lambda weight: int((1 - rho / weight) * SCALE) if rho < weight else -1
    sl, sr = pick(l).where(F.col(l.pref) > least(score.a)), pick(r).where(F.col(r.pref) > least(score.b))
    pairs = sl.groupBy(*l.keys).agg(F.count("*").alias("_cl")).join(sr.groupBy(*r.keys).agg(F.count("*").alias("_cr")), list(l.keys))
    return (
        sl.agg((F.count("*") * up).alias("n_l")).crossJoin(sr.agg((F.count("*") * up).alias("n_r")))
        .crossJoin(pairs.agg((F.coalesce(F.sum(F.col("_cl") * F.col("_cr")), F.lit(0)) * up).alias("n_o")))
    )


def calibrate(spark: SparkSession, sizes: tuple[int, ...] = (20_000, 80_000, 160_000)) -> tuple[float, float, float]:
    """Seconds per left row, right row and sort comparison, from timed probe jobs and least squares."""
    rows, seconds = [], []
    for n in sizes:
        for m in (n, 2 * n):
            l, r = spark.range(n).withColumn("x", F.rand(1)), spark.range(m).withColumn("y", F.rand(2))
            j = l.join(r, "id")
            for sort in (False, True):
                began = time.perf_counter()
                (j.orderBy(F.desc(F.col("x") + F.col("y"))) if sort else j).write.format("noop").mode("overwrite").save()
                rows.append((n, m, sort * n * math.log2(n)))
                seconds.append(time.perf_counter() - began)
    beta = np.linalg.lstsq(np.array(rows), np.array(seconds), rcond=None)[0]
    return tuple(float(max(b, 1e-12)) for b in beta)


def groups_by_rows(weight: np.ndarray, lines: int, first: float, growth: float, most: float) -> list[tuple[int, int]]:
    """Ranges of lines of about ``first`` foreseen results, then ``growth`` times as many each time, at most ``most``
    unless a single line holds more. Lines without foreseen results join the range that follows them."""
    out, start, held, target = [], 0, 0.0, first
    zones = len(weight)
    for k in range(lines):
        held += float(weight[k]) if k < lines - 1 else float(weight[k:zones].sum())
        if held >= target and k < lines - 1:
            out.append((start, k))
            start, held, target = k + 1, 0.0, min(target * growth, most)
    out.append((start, lines - 1))
    # a small remainder is not worth a batch of its own
    if len(out) > 1 and held < out_least(out, weight) and held + float(weight[out[-2][0] : out[-2][1] + 1].sum()) <= most:
        (a, _), (_, d) = out[-2], out.pop()
        out[-1] = (a, d)
    return out


def out_least(groups: list[tuple[int, int]], weight: np.ndarray) -> float:
    """A quarter of the foreseen results of the last whole group."""
    a, b = groups[-2]
    return float(weight[a : b + 1].sum()) / 4


#: Left rows that the sample for foreseen results is to hold, about; all rows where there are fewer.
SAMPLE_ROWS = 50_000


def zone_weights(l, r, shape) -> np.ndarray:
    """Foreseen results of each zone from a sample of keys, the same on both sides, scaled up. As many numbers as zones."""
    n = max(l.rows, r.rows, 1)
    per_mille = min(1000, max(1, -(-SAMPLE_ROWS * 1000 // n)))
    some = lambda s: s.df if per_mille == 1000 else s.df.where(F.pmod(F.xxhash64(*s.keys), F.lit(1000)) < per_mille)
    joined = some(l).join(some(r), list(l.keys)).groupBy(shape.zone(F.col(l.pref), F.col(r.pref)).alias("zone")).agg(F.count("*").alias("n"))
    out = np.zeros(shape.zones)
    for z, count in joined.collect():  # one row per zone of the plan
        out[z] = count * 1000.0 / per_mille
    return out


_measured_costs: dict[str, tuple[float, float, float]] = {}


def measured(l, r, score: Linear, *, beta=None, gamma: float | None = None, n_l: float | None = None, n_r: float | None = None, **rest) -> dict:
    """Cost coefficients, sizes and selectivity for ``choose``: what is not given is timed once per application, counted or sampled."""
    spark = l.spark
    if beta is None:
        app = spark.sparkContext.applicationId
        beta = _measured_costs.get(app) or _measured_costs.setdefault(app, calibrate(spark))
    n_l, n_r = n_l if n_l is not None else l.rows, n_r if n_r is not None else r.rows
    if gamma is None:
        sized = sampled_estimates(l, r, score, float(max(score.a, score.b)), per_mille=min(1000, max(1, -(-SAMPLE_ROWS * 1000 // max(n_l, n_r, 1))))).first()
        gamma = sized["n_o"] / (n_l * n_r) if n_l and n_r else 0.0
    return {"beta": beta, "gamma": gamma, "n_l": n_l, "n_r": n_r, **rest}


def rows_moved(strategy: str, n_l: float, n_r: float, n_results: float, groups: int) -> float:
    """Rows that a full run reads or keeps: ``both`` reads inputs again for each group of lines and keeps nothing back,
    ``inputs`` reads each row as new and as old, and writes and reads every result on its way through a buffer."""
    return groups * (n_l + n_r) if strategy == "both" else 2 * (n_l + n_r) + 2 * n_results


def pick_strategy(n_l: float, n_r: float, n_results: float, groups: int) -> str:
    """The strategy that moves fewer rows: ``inputs`` where input outweighs results, ``both`` where results do."""
    return min(("both", "inputs"), key=lambda s: rows_moved(s, n_l, n_r, n_results, groups))


def skewed_keys(s, share: float = 0.01) -> DataFrame:
    """Keys that hold more than ``share`` of a side: candidates for salting."""
    total = s.df.agg(F.count("*").alias("_all"))
    return s.df.groupBy(*s.keys).agg(F.count("*").alias("n")).crossJoin(F.broadcast(total)).where(F.col("n") > share * F.col("_all")).drop("_all")


def band_histogram(s: Scored, p: int) -> DataFrame:
    return s.df.groupBy(band(F.col(s.pref), p).alias("band")).agg(F.count("*").alias("n"))
