"""The registered queries of the join engine and, for each that SQL can express, its DuckDB text."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from isoband import workloads as W
from isoband.functions import geometry as G
from isoband.functions.scores import Linear, Max, Min, Monotone
from isoband.operators import banded, baselines, measures, multiway, series_counts, threshold_counts
from isoband.operators.scored import Scored, scored_relation, scored_sql
from isoband.plans import engine, layout, planner
from isoband.plans.durable import cut, fresh_path
from isoband.plans.planner import BandPlan
from isoband.sources import table
from isoband import surrounding

Query = Callable[[SparkSession, str], DataFrame]


def _plan(weights: tuple[int, int], per_unit: int = W.PER_UNIT) -> BandPlan:
    return BandPlan(*weights, weights[0] * per_unit, weights[1] * per_unit)


def _frame(name: str, weights: tuple[int, int], strategy: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = W.WORKLOADS[name].sides(spark, sf_dir)
        out = banded.joined(l, r, Linear(*weights), _plan(weights), strategy=strategy)
        return out.select(*l.keys, "score", "band_l", "band_r", "zone", "produced_step", "emit_step")

    return run


def frame_ctes(name: str, weights: tuple[int, int], strategy: str, sides: tuple[str, str] = ("l", "r"), extra: str = "") -> str:
    """CTEs ending in f: the result frame of a workload by the direct integer formulas."""
    a, b = weights
    p = _plan(weights)
    keys = W.WORKLOADS[name].keys
    step = "band_l + band_r" if strategy == "both" else "greatest(band_l, band_r)"
    return f"""{W.WORKLOADS[name].sql()}{extra},
j AS (SELECT {', '.join(keys)}, x, y, ({a} * x + {b} * y)::BIGINT AS score, {G.band_sql('x', p.p_l)} AS band_l, {G.band_sql('y', p.p_r)} AS band_r FROM {sides[0]} JOIN {sides[1]} USING ({', '.join(keys)})),
f AS (SELECT *, {G.zone_sql('score', a, b, p.p_l, p.p_r)} AS zone, ({step})::INTEGER AS produced_step, least({G.zone_sql('score', a, b, p.p_l, p.p_r)}, {p.lines - 1})::INTEGER AS emit_step FROM j)"""


def _frame_sql(name: str, weights: tuple[int, int], strategy: str) -> str:
    keys = ", ".join(W.WORKLOADS[name].keys)
    return f"WITH {frame_ctes(name, weights, strategy)} SELECT {keys}, score, band_l, band_r, zone, produced_step, emit_step FROM f"


_stores: dict[tuple, tuple] = {}


def stored_sides(spark: SparkSession, sf_dir: str, name: str) -> tuple[layout.Stored, layout.Stored]:
    """The sides of a workload in their stored layout, written once per application and read by every run on them."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _stores:
        l, r = W.WORKLOADS[name].sides(spark, sf_dir)
        _stores[key] = layout.store(l), layout.store(r)
    return _stores[key]


def _delivery(name: str, weights: tuple[int, int], strategy: str, relaxed: bool) -> Callable[[SparkSession, str], engine.ProgressiveResult]:
    def run(spark: SparkSession, sf_dir: str) -> engine.ProgressiveResult:
        l, r = stored_sides(spark, sf_dir, name)
        goal = {"epsilon": W.EPSILON} if relaxed else {"p": (_plan(weights).p_l, _plan(weights).p_r)}
        return engine.progressive_join(l, r, Linear(*weights), strategy=strategy, **goal)

    return run


def _precise(name: str, weights: tuple[int, int], strategy: str) -> Query:
    """The precise variant as delivered by the loop: every result with the position at which it came out."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = _delivery(name, weights, strategy, False)(spark, sf_dir).positions()
        return out.select(*W.WORKLOADS[name].keys, "x", "y", "score", "band_l", "band_r", "zone", "produced_step", "emit_step", "position")

    return run


def _precise_sql(name: str, weights: tuple[int, int], strategy: str) -> str:
    keys = ", ".join(W.WORKLOADS[name].keys)
    return f"""WITH {frame_ctes(name, weights, strategy)} SELECT {keys}, x, y, score, band_l, band_r, zone, produced_step, emit_step,
row_number() OVER (ORDER BY score DESC, {keys}, x DESC, y DESC)::BIGINT AS position FROM f"""


def _relaxed(name: str, weights: tuple[int, int], strategy: str) -> Query:
    """The relaxed variant as delivered: bands chosen from epsilon, no sort by score. Results carry the positions at
    which their zone began and ended to come out."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = _delivery(name, weights, strategy, True)(spark, sf_dir).positions()
        spans = out.groupBy("zone").agg(F.min("position").alias("zone_first"), F.max("position").alias("zone_last"))
        return out.join(F.broadcast(spans), "zone").select(*W.WORKLOADS[name].keys, "score", "zone", "emit_step", "zone_first", "zone_last")

    return run


def _relaxed_sql(name: str, weights: tuple[int, int], strategy: str) -> str:
    keys = ", ".join(W.WORKLOADS[name].keys)
    return f"""WITH {frame_ctes(name, weights, strategy)}, s AS (SELECT zone, count(*) AS n, sum(count(*)) OVER (ORDER BY zone) AS upto FROM f GROUP BY zone)
SELECT {keys}, score, f.zone AS zone, emit_step, (upto - n + 1)::BIGINT AS zone_first, upto::BIGINT AS zone_last FROM f JOIN s ON f.zone = s.zone"""


def _delivered_error(name: str, weights: tuple[int, int], strategy: str) -> Query:
    """Whether the worst rise of score in the relaxed delivery stays within epsilon, and in the precise one at zero."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = None
        for relaxed in (False, True):
            error = measures.delivered_error(_delivery(name, weights, strategy, relaxed)(spark, sf_dir).delivered())
            bound = int(W.EPSILON * G.SCALE) if relaxed else 0
            one = error.select(F.lit("relaxed" if relaxed else "precise").alias("mode"), (F.col("worst") <= bound).alias("within"))
            out = one if out is None else out.unionByName(one)
        return out

    return run


def _blocking(name: str, weights: tuple[int, int]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = W.WORKLOADS[name].sides(spark, sf_dir)
        score = Linear(*weights)
        found = l.df.join(r.df, list(l.keys)).withColumn("score", score.column(F.col("x"), F.col("y")))
        return baselines.ranked_by_cells(found, l.keys, sum(weights) * G.SCALE, sides=(l, r, score)).select(*l.keys, "x", "y", "score", "rank")

    return run


def _blocking_sql(name: str, weights: tuple[int, int]) -> str:
    keys = ", ".join(W.WORKLOADS[name].keys)
    return f"""WITH {W.WORKLOADS[name].sql()}, j AS (SELECT {keys}, x, y, ({weights[0]} * x + {weights[1]} * y)::BIGINT AS score FROM l JOIN r USING ({keys}))
SELECT *, row_number() OVER (ORDER BY score DESC, {keys}, x DESC, y DESC)::BIGINT AS rank FROM j"""


def _threshold(name: str, weights: tuple[int, int], pull: str = "round_robin") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = W.WORKLOADS[name].sides(spark, sf_dir)
        return baselines.threshold_any_k(l, r, Linear(*weights), pull=pull).select("score", "gen_step", "emit_step", "early")

    return run


def threshold_ctes(name: str, weights: tuple[int, int], sides: tuple[str, str] = ("l", "r"), extra: str = "") -> str:
    """CTEs ending in t: score, gen_step, emit_step, early. Rows of equal preference and key swap without effect on counts
    only if steps are taken as a bag, which is what the query returns."""
    a, b = weights
    w = (W.WORKLOADS | W.EXAMPLES)[name]
    keys = ", ".join(w.keys)
    # floor division also for negative numerators
    div = lambda e, d: f"((({e}) - ((({e}) % {d}) + {d}) % {d}) // {d})"
    l, r = sides
    return f"""{w.sql()}{extra},
n AS (SELECT (SELECT count(*) FROM {l}) AS nl, (SELECT count(*) FROM {r}) AS nr, (SELECT max(x) FROM {l}) AS x0, (SELECT max(y) FROM {r}) AS y0),
lr AS (SELECT {keys}, x, row_number() OVER (ORDER BY x DESC, {keys}) AS rk FROM {l}),
rr AS (SELECT {keys}, y, row_number() OVER (ORDER BY y DESC, {keys}) AS rk FROM {r}),
lk AS (SELECT {keys}, x, rk, CASE WHEN rk <= nr THEN 2 * rk - 1 ELSE nr + rk END AS st FROM lr, n),
rk AS (SELECT {keys}, y, rk, CASE WHEN rk <= nl THEN 2 * rk ELSE nl + rk END AS st FROM rr, n),
lx AS (SELECT x, max(rk) AS c FROM lr GROUP BY x), ry AS (SELECT y, max(rk) AS c FROM rr GROUP BY y),
m AS (SELECT ({a} * x + {b} * y)::BIGINT AS score, greatest(lk.st, rk.st) AS gen FROM lk JOIN rk USING ({keys})),
v AS (SELECT score, gen, {div(f'score - {b} * y0', a)} AS vl, {div(f'score - {a} * x0', b)} AS vr, nl, nr, x0, y0 FROM m, n),
v1 AS (SELECT v.*, coalesce(lx.c, 0) + 1 AS fl FROM v ASOF LEFT JOIN lx ON v.vl < lx.x),
v2 AS (SELECT v1.*, coalesce(ry.c, 0) + 1 AS fr FROM v1 ASOF LEFT JOIN ry ON v1.vr < ry.y),
v3 AS (SELECT v2.*, CASE WHEN vl >= x0 THEN 0 ELSE a.st END AS sl FROM v2 LEFT JOIN (SELECT rk AS no, st FROM lk) a ON a.no = v2.fl),
v4 AS (SELECT v3.*, CASE WHEN vr >= y0 THEN 0 ELSE b.st END AS sr FROM v3 LEFT JOIN (SELECT rk.rk AS no, st FROM rk) b ON b.no = v3.fr),
t AS (SELECT score, gen::BIGINT AS gen_step, (CASE WHEN sl IS NULL OR sr IS NULL THEN nl + nr + 1 ELSE greatest(gen, sl, sr) END)::BIGINT AS emit_step,
  CASE WHEN sl IS NULL OR sr IS NULL THEN false ELSE greatest(gen, sl, sr) <= nl + nr END AS early FROM v4)"""


def _measured(name: str, weights: tuple[int, int], strategy: str, measure: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: measure(_frame(name, weights, strategy)(spark, sf_dir))


def _progress_sql(ctes: str, source: str, step: str = "emit_step") -> str:
    return f"WITH {ctes} SELECT {step}::BIGINT AS step, count(*) AS n, sum(count(*)) OVER (ORDER BY {step})::BIGINT AS cum FROM {source} GROUP BY {step}"


HELD_SQL = """, mv AS (SELECT produced_step AS step, 1 AS d FROM f UNION ALL SELECT emit_step + 1, -1 FROM f), hs AS (SELECT step, sum(d) AS d FROM mv GROUP BY step)
SELECT max(h)::BIGINT AS peak FROM (SELECT sum(d) OVER (ORDER BY step) AS h FROM hs)"""
LIVE_SQL = """, sp AS (SELECT zone, emit_step, min(produced_step) AS a FROM f GROUP BY zone, emit_step), mv AS (SELECT a AS step, 1 AS d FROM sp UNION ALL SELECT emit_step + 1, -1 FROM sp),
hs AS (SELECT step, sum(d) AS d FROM mv GROUP BY step) SELECT max(h)::BIGINT AS live FROM (SELECT sum(d) OVER (ORDER BY step) AS h FROM hs)"""
SORT_SQL = """, z AS (SELECT zone, count(*) AS n FROM f GROUP BY zone) SELECT round(sum(n * log2(n)))::BIGINT AS by_zone, round(sum(n) * log2(sum(n)))::BIGINT AS "full" FROM z"""


def _ttf(name: str, weights: tuple[int, int]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = W.WORKLOADS[name].sides(spark, sf_dir)
        plan = _plan(weights)
        frame = banded.joined(l, r, Linear(*weights), plan)
        steps = measures.time_to_fraction(measures.progress(frame))
        return steps.join(measures.rows_read(l, r, plan), "step").select("percent", "step", F.col("rows").alias("rows_read"))

    return run


def _ttf_sql(name: str, weights: tuple[int, int]) -> str:
    p = _plan(weights)
    return f"""WITH {frame_ctes(name, weights, 'both')}, c AS (SELECT emit_step AS step, sum(count(*)) OVER (ORDER BY emit_step) AS cum FROM f GROUP BY emit_step),
q AS (SELECT percent, min(step) AS step FROM c, (SELECT unnest([1, 10]) AS percent) WHERE cum * 100 >= (SELECT max(cum) FROM c) * percent GROUP BY percent)
SELECT percent::INTEGER AS percent, step::BIGINT AS step, ((SELECT count(*) FROM l WHERE {G.band_sql('x', p.p_l)} <= step) + (SELECT count(*) FROM r WHERE {G.band_sql('y', p.p_r)} <= step))::BIGINT AS rows_read FROM q"""


def _series(kind: str, m: int, weights: tuple[int, int]) -> Query:
    """zone, n, total score of a scaled series."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        pairs = W.series_pairs(*W.WORKLOADS["w1"].sides(spark, sf_dir), kind, m)
        frame = banded.framed(pairs, Linear(*weights), _plan(weights))
        return frame.groupBy("zone").agg(F.count("*").alias("n"), F.sum("score").alias("total"))

    return run


def _series_sql(kind: str, m: int, weights: tuple[int, int]) -> str:
    ctes = frame_ctes("w1", weights, "both", ("ls", "rs"), ", " + W.series_sql(kind, m))
    return f"WITH {ctes} SELECT zone, count(*) AS n, sum(score)::BIGINT AS total FROM f GROUP BY zone"


FIG = [(1, 1_000_000_000), (2, 400_000_000), (3, 300_000_000), (4, 200_000_000)]


def example_sides(spark: SparkSession) -> tuple[Scored, Scored]:
    schema = lambda c: StructType([StructField("key", LongType()), StructField(c, LongType())])
    return Scored(spark.createDataFrame(FIG, schema("x")), ("key",), "x"), Scored(spark.createDataFrame(FIG, schema("y")), ("key",), "y")


def fig3_banded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers joined with themselves, five bands a side."""
    l, r = W.EXAMPLES["fig3"].sides(spark, sf_dir)
    return banded.joined(l, r, Linear(1, 1), BandPlan(1, 1, 5, 5)).select("key", "score", "band_l", "band_r", "zone", "produced_step", "emit_step")


def fig3_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.threshold_any_k(*W.EXAMPLES["fig3"].sides(spark, sf_dir), Linear(1, 1)).select("key", "score", "gen_step", "emit_step", "early")


def precise_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Position of every result as the loop delivers it: by batch, partition of the batch and row of the partition."""
    return _delivery("w1", (1, 1), "both", False)(spark, sf_dir).positions().select("key", "score", "position")


def negative_weight(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cheap lines first: -x + y through the rewrite, as delivered."""
    l, r = stored_sides(spark, sf_dir, "w1")
    return engine.progressive_join(l, r, Linear(-1, 1), p=W.PER_UNIT).positions().select("key", "score", "zone", "emit_step", "position")


def _one_sided(a: int, b: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = stored_sides(spark, sf_dir, "w1")
        return engine.progressive_join(l, r, Linear(a, b), p=W.PER_UNIT).positions().select("key", "score", "zone", "emit_step", "position")

    return run


def _min_score(strategy: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = stored_sides(spark, sf_dir, "w1")
        return engine.progressive_join(l, r, Min(), p=W.PER_UNIT, strategy=strategy).positions().select("key", "score", "zone", "emit_step", "position")

    return run


def max_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    l, r = W.WORKLOADS["w1"].sides(spark, sf_dir)
    return baselines.ranked(baselines.blocking(l, r, Max()), ("key",)).select("key", "score", "rank")


def monotone_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    """x * y by cells, as delivered; score in millionths, step of production and release as cell numbers."""
    l, r = stored_sides(spark, sf_dir, "w3")
    out = engine.progressive_join(l, r, Monotone(lambda x, y: x * y, lambda x, y: x * y), p=20).positions()
    return out.select("key", "x", "y", "band_l", "band_r", F.round(F.col("score") * 1_000_000).cast("long").alias("score_ppm"), "produced_step", "emit_step", "position")


MONOTONE_SQL = f"""g AS (SELECT i, j, (1 - i / 20.0::DOUBLE) * (1 - j / 20.0::DOUBLE) AS top FROM (SELECT unnest(range(20)) AS i), (SELECT unnest(range(20)) AS j)),
c AS (SELECT i, j, row_number() OVER (ORDER BY top DESC, i, j) - 1 AS no, coalesce(lead(top) OVER (ORDER BY top DESC, i, j), '-infinity'::DOUBLE) AS after FROM g),
fl AS (SELECT after, min(no) AS no FROM c GROUP BY after),
m AS (SELECT key, x, y, {G.band_sql('x', 20)} AS band_l, {G.band_sql('y', 20)} AS band_r, (x / 1000000000.0::DOUBLE) * (y / 1000000000.0::DOUBLE) AS s FROM l JOIN r USING (key)),
mm AS (SELECT m.*, c.no AS produced, fl.no AS safe FROM m JOIN c ON c.i = band_l AND c.j = band_r ASOF JOIN fl ON m.s >= fl.after)"""


def _three_way(weights: tuple[int, int, int], per_unit: int = 50) -> Query:
    """The three-way tree as its root delivers it."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        c = scored_relation(table(spark, sf_dir, "customer"), {"custkey": "c_custkey"}, "c_acctbal", pref="pref")
        o = scored_relation(table(spark, sf_dir, "orders"), {"custkey": "o_custkey", "orderkey": "o_orderkey"}, "o_totalprice", pref="pref")
        i = scored_relation(table(spark, sf_dir, "lineitem"), {"orderkey": "l_orderkey"}, "l_extendedprice", pref="pref")
        root = multiway.join(multiway.join(multiway.leaf(c, weights[0]), multiway.leaf(o, weights[1])), multiway.leaf(i, weights[2]))
        out = multiway.run(root, per_unit).positions()
        return out.select("custkey", "orderkey", F.col("score").cast("long").alias("score"), "zone", "position")

    return run


def _three_way_sql(weights: tuple[int, int, int], per_unit: int = 50) -> str:
    total = sum(weights)
    c = scored_sql("customer", {"custkey": "c_custkey"}, "c_acctbal", "x")
    o = scored_sql("orders", {"custkey": "o_custkey", "orderkey": "o_orderkey"}, "o_totalprice", "y")
    i = scored_sql("lineitem", {"orderkey": "l_orderkey"}, "l_extendedprice", "z")
    s = f"({weights[0]} * x + {weights[1]} * y + {weights[2]} * z)::BIGINT"
    return f"""WITH c AS ({c}), o AS ({o}), i AS ({i}), j AS (SELECT custkey, orderkey, {s} AS score FROM c JOIN o USING (custkey) JOIN i USING (orderkey))
SELECT custkey, orderkey, score, row_number() OVER (ORDER BY score DESC, orderkey, custkey)::BIGINT AS position, least((({total * G.SCALE} - score) * {total * per_unit}) // {total * G.SCALE}, {total * per_unit - 1})::INTEGER AS zone FROM j"""


def plan_epsilon(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bands for the order error of the relaxed variants, and what they make of the main workload: bands that hold rows on
    each side, and the widest score span inside one."""
    l, r = W.WORKLOADS["w1"].sides(spark, sf_dir)
    out = None
    for a, b in W.WEIGHTS:
        p = planner.bands_for_epsilon(a, b, W.EPSILON)
        one = _bands_used(l, p.p_l, a, "l").crossJoin(_bands_used(r, p.p_r, b, "r"))
        one = one.select(*[F.lit(v).alias(n) for n, v in (("a", a), ("b", b), ("p_l", p.p_l), ("p_r", p.p_r))], "used_l", "used_r", F.greatest("span_l", "span_r").alias("span"))
        out = one if out is None else out.unionByName(one)
    return out


def _bands_used(s: Scored, p: int, weight: int, side: str) -> DataFrame:
    bands = s.with_band(p).df.groupBy("band").agg(((F.max(s.pref) - F.min(s.pref)) * weight).alias("span"))
    return bands.agg(F.count("*").alias(f"used_{side}"), F.max("span").alias(f"span_{side}"))


def _plan_epsilon_sql() -> str:
    used = lambda t, c, p, w: f"(SELECT count(*) AS used, max(span) AS span FROM (SELECT {w} * (max({c}) - min({c})) AS span FROM {t} GROUP BY {G.band_sql(c, p)}))"
    one = lambda a, b, p, q: f"SELECT {a}::INTEGER AS a, {b}::INTEGER AS b, {p}::INTEGER AS p_l, {q}::INTEGER AS p_r, u.used AS used_l, v.used AS used_r, greatest(u.span, v.span)::BIGINT AS span FROM {used('l', 'x', p, a)} u, {used('r', 'y', q, b)} v"
    return f"WITH {W.WORKLOADS['w1'].sql()} {one(1, 1, 200, 200)} UNION ALL {one(10, 1, 2000, 200)}"


def plan_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bands for a first response of half a second under fixed cost coefficients, with sizes counted on the tables."""
    l, r = W.WORKLOADS["w1"].sides(spark, sf_dir)
    return spark.createDataFrame(first_bands(*planner.selectivity(l, r).first()), "a int, b int, p_l int, p_r int")


def first_bands(n_l: int, n_r: int, n: int) -> list[tuple[int, int, int, int]]:
    """a, b, p_l, p_r for both weightings. The width counts to nine decimals, the unit of preferences."""
    rows = []
    for a, b in W.WEIGHTS:
        rho = planner.rho_for_first(0.5, (1e-4, 1e-4, 1e-4), n / (n_l * n_r), n_l, n_r, a, b, 1)
        p = planner.balanced(a, b, round(rho, 9))
        rows.append((a, b, p.p_l, p.p_r))
    return rows


#: The widest band within the response time by its own bisection: 80 halvings of the cost inequality.
PLAN_FIRST_SQL = f"""WITH RECURSIVE {W.WORKLOADS['w1'].sql()}, g AS (SELECT (SELECT count(*) FROM l)::DOUBLE AS nl, (SELECT count(*) FROM r)::DOUBLE AS nr, (SELECT count(*) FROM l JOIN r USING (key))::DOUBLE AS n),
w AS (SELECT * FROM (VALUES (1, 1), (10, 1)) AS v(a, b)),
s AS (SELECT a, b, 0.0::DOUBLE AS lo, least(a, b)::DOUBLE AS hi, 0 AS k, nl, nr, n FROM w, g
  UNION ALL SELECT a, b, CASE WHEN c <= 0.5 THEN mid ELSE lo END, CASE WHEN c <= 0.5 THEN hi ELSE mid END, k + 1, nl, nr, n FROM
  (SELECT *, 1e-4::DOUBLE * (mid * nl / a) + 1e-4::DOUBLE * (mid * nr / b) + 1e-4::DOUBLE * o * log2(greatest(o, 1.0)) AS c FROM
   (SELECT *, (lo + hi) / 2 AS mid, n / (nl * nr) * (((lo + hi) / 2) * nl / a) * (((lo + hi) / 2) * nr / b) AS o FROM s WHERE k < 80)))
SELECT a::INTEGER AS a, b::INTEGER AS b, (a * ceil(1 / round(lo, 9)))::INTEGER AS p_l, (b * ceil(1 / round(lo, 9)))::INTEGER AS p_r FROM s WHERE k = 80"""


def _selectivity(name: str) -> Query:
    return lambda spark, sf_dir: planner.selectivity(*W.WORKLOADS[name].sides(spark, sf_dir))


def _selectivity_sql(name: str) -> str:
    keys = ", ".join(W.WORKLOADS[name].keys)
    return f"WITH {W.WORKLOADS[name].sql()} SELECT (SELECT count(*) FROM l) AS n_l, (SELECT count(*) FROM r) AS n_r, (SELECT count(*) FROM l JOIN r USING ({keys})) AS n_results"


def _normalised(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = W.WORKLOADS[name].sides(spark, sf_dir)
        side = lambda s, n: s.df.agg(F.lit(n).alias("side"), F.count("*").alias("n"), F.sum(s.pref).alias("total"), F.min(s.pref).alias("low"), F.max(s.pref).alias("high"))
        return side(l, "l").unionByName(side(r, "r"))

    return run


def _normalised_sql(name: str) -> str:
    one = lambda t, c: f"SELECT '{t}' AS side, count(*) AS n, sum({c})::BIGINT AS total, min({c}) AS low, max({c}) AS high FROM {t}"
    return f"WITH {W.WORKLOADS[name].sql()} {one('l', 'x')} UNION ALL {one('r', 'y')}"


def revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.revisits(*W.WORKLOADS["w1"].sides(spark, sf_dir), _plan((1, 1)))


def _top_k(k: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = W.WORKLOADS["w1"].sides(spark, sf_dir)
        return baselines.top_k(l, r, Linear(1, 1), k).select("key", "x", "y", "score")

    return run


def any_k_prefix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first 100 results through the loop; later lines are not computed."""
    rows = _delivery("w1", (1, 1), "both", False)(spark, sf_dir).take(100)
    return spark.createDataFrame([(k + 1, x["key"], x["score"]) for k, x in enumerate(rows)], "position long, key long, score long")


def until_floor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Results down to nine tenths of the best possible score, in delivery order."""
    rows = _delivery("w1", (1, 1), "both", False)(spark, sf_dir).until(1_800_000_000)
    return spark.createDataFrame([(k + 1, x["key"], x["score"]) for k, x in enumerate(rows)], "position long, key long, score long")


def _threshold_top(name: str, ks: tuple[int, ...] = (10, 100, 1000)) -> Query:
    """The bounded threshold join, which reads to a doubling depth until k results are safe."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = W.WORKLOADS[name].sides(spark, sf_dir)
        out = None
        for k in ks:
            one = baselines.top_k_depth(baselines.threshold_top_k(l, r, Linear(1, 1), k), k)
            out = one if out is None else out.unionByName(one)
        return out

    return run


def _threshold_top_sql(name: str, ks: tuple[int, ...] = (10, 100, 1000)) -> str:
    each = " UNION ALL ".join(f"SELECT {k}::INTEGER AS k, count(*) AS n, min(score) AS last_score, max(emit_step) AS depth FROM (SELECT * FROM t ORDER BY score DESC, emit_step LIMIT {k})" for k in ks)
    return f"WITH {threshold_ctes(name, (1, 1))} {each}"


def local_joins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The four physical joins inside a batch give the same results in the same order: rows, sum of score x position."""
    l, r = stored_sides(spark, sf_dir, "w3")
    out = None
    for hint in (None, "merge", "shuffle_hash", "broadcast"):
        got = engine.progressive_join(l, r, Linear(1, 1), p=W.PER_UNIT, local_join=hint).positions()
        one = got.agg(F.lit(hint or "chosen").alias("join_kind"), F.count("*").alias("n"), F.sum(F.col("score").cast("decimal(38,0)") * F.col("position")).cast("string").alias("checksum"))
        out = one if out is None else out.unionByName(one)
    return out


def _grid(kind: str, m: int, weights: tuple[int, int]) -> Query:
    """Counted measures of a scaled series for the blocking join and all four banded variants."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        l, r = W.WORKLOADS["w1"].sides(spark, sf_dir)
        plan = _plan(weights)
        read = cut(measures.rows_read_by_band(W.series_bands(l, kind, m, plan.p_l), W.series_bands(r, kind, m, plan.p_r), plan))
        # at the last line all rows are read, copies included
        rows = read.agg(F.max("rows")).first()[0] // (1 if kind == "e1" else m)
        return measures.summary_of_counts(cut(series_counts.banded_counts(l, r, Linear(*weights), plan, kind, m, rows)), plan, read)

    return run


def _grid_sql(kind: str, m: int, weights: tuple[int, int]) -> str:
    p = _plan(weights)
    ctes = frame_ctes("w1", weights, "both", ("ls", "rs"), ", " + W.series_sql(kind, m))
    text = f"""WITH {ctes}, cu AS (SELECT emit_step AS step, sum(count(*)) OVER (ORDER BY emit_step) AS cum FROM f GROUP BY emit_step),
q AS (SELECT percent, min(step) AS step FROM cu, (SELECT unnest([1, 10]) AS percent) WHERE cum * 100 >= (SELECT max(cum) FROM cu) * percent GROUP BY percent),
qr AS (SELECT percent, step, (SELECT count(*) FROM ls WHERE {G.band_sql('x', p.p_l)} <= step) + (SELECT count(*) FROM rs WHERE {G.band_sql('y', p.p_r)} <= step) AS rows_read FROM q),
zz AS (SELECT zone, count(*) AS n FROM f GROUP BY zone),
st AS (SELECT 'i' AS s, greatest(band_l, band_r) AS step, count(*) AS d FROM f GROUP BY ALL UNION ALL SELECT 'b', band_l + band_r, count(*) FROM f GROUP BY ALL),
mv AS (SELECT s, step, d FROM st UNION ALL SELECT s, emit_step + 1, -count(*) FROM f, (SELECT unnest(['i', 'b']) AS s) GROUP BY ALL),
pk AS (SELECT s, max(h) AS peak FROM (SELECT s, sum(sum(d)) OVER (PARTITION BY s ORDER BY step) AS h FROM mv GROUP BY s, step) GROUP BY s),
v AS (SELECT unnest(['pi', 'pb', 'ri', 'rb']) AS variant)
SELECT 'blk' AS variant, 'comparisons' AS measure, round(sum(n) * log2(sum(n)))::BIGINT AS value FROM zz
UNION ALL SELECT 'all', 'results', sum(n)::BIGINT FROM zz
UNION ALL SELECT variant, 'line_of_' || percent, step::BIGINT FROM v, qr
UNION ALL SELECT variant, 'rows_read_' || percent, rows_read::BIGINT FROM v, qr
UNION ALL SELECT variant, 'peak', peak::BIGINT FROM v JOIN pk ON pk.s = substr(variant, 2, 1)
UNION ALL SELECT variant, 'comparisons', CASE WHEN variant LIKE 'p%' THEN (SELECT round(sum(n * log2(n))) FROM zz) ELSE 0 END::BIGINT FROM v"""
    return text


def _threshold_grid(kind: str, m: int, weights: tuple[int, int]) -> Query:
    """Counted measures of a scaled series for the threshold join."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return threshold_counts.series_summary(*W.WORKLOADS["w1"].sides(spark, sf_dir), Linear(*weights), kind, m)

    return run


def _threshold_grid_sql(kind: str, m: int, weights: tuple[int, int]) -> str:
    return f"""WITH {threshold_ctes("w1", weights, ("ls", "rs"), ", " + W.series_sql(kind, m))},
mv AS (SELECT gen_step AS step, count(*) AS d FROM t GROUP BY ALL UNION ALL SELECT emit_step + 1, -count(*) FROM t GROUP BY ALL),
pk AS (SELECT max(h) AS peak FROM (SELECT sum(sum(d)) OVER (ORDER BY step) AS h FROM mv GROUP BY step)),
cu AS (SELECT emit_step AS step, sum(count(*)) OVER (ORDER BY emit_step) AS cum FROM t GROUP BY emit_step),
q AS (SELECT percent, min(step) AS step FROM cu, (SELECT unnest([1, 10]) AS percent) WHERE cum * 100 >= (SELECT max(cum) FROM cu) * percent GROUP BY percent)
SELECT 'results' AS measure, count(*)::BIGINT AS value FROM t UNION ALL SELECT 'early', count(*) FILTER (early)::BIGINT FROM t
UNION ALL SELECT 'peak', peak::BIGINT FROM pk UNION ALL SELECT 'step_of_' || percent, step::BIGINT FROM q"""


def threshold_peak(name: str, weights: tuple[int, int]) -> Query:
    return lambda spark, sf_dir: baselines.queue_length(_threshold(name, weights)(spark, sf_dir)).agg(F.max("n").alias("peak"))


def embedding_preference(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors of one label joined with each other, by their cosine to the vector with the smallest id."""
    e = table(spark, sf_dir, "embeddings").where("embedding IS NOT NULL")
    probe = e.orderBy("vec_id").limit(1).select(F.col("embedding").alias("p"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, v: s + v)
    cos = dot(F.col("embedding"), F.col("p")) / F.sqrt(dot(F.col("embedding"), F.col("embedding")) * dot(F.col("p"), F.col("p")))
    v = e.crossJoin(F.broadcast(probe)).select("vec_id", F.col("label").cast("long").alias("label"), ((cos + 1) / 2).alias("c"))
    l = scored_relation(v, {"key": "label"}, "c", method="given", pref="x")
    r = scored_relation(v, {"key": "label"}, "c", method="given", pref="y")
    # slices a hundredth of a band wide, so that the last digit of a cosine cannot move a count
    return banded.joined(l, r, Linear(1, 1), _plan((1, 1))).groupBy(F.call_function("div", F.col("score"), F.lit(10_000_000)).alias("slice")).agg(F.count("*").alias("n"))


def quantile_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Opt-in normalisation by rank share, summarised by band."""
    s = scored_relation(W._source(spark, sf_dir, "purchases"), {"key": "user_id"}, "value", method="quantile")
    return s.with_band(10).df.groupBy("band").agg(F.count("*").alias("n"))


def stream_inputs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main workload as a stream of 20 bands, two files of each side per micro-batch: every match with the position
    at which it was released."""
    from isoband.streaming import band_stream, released, released_by_marks, symmetric_join

    l, r = W.WORKLOADS["w1"].sides(spark, sf_dir)
    plan, base = _plan((1, 1), 20), fresh_path(spark, "stream")
    layout.write_band_files(l, f"{base}/l", plan.p_l)
    layout.write_band_files(r, f"{base}/r", plan.p_r)
    left = band_stream(spark, f"{base}/l", spark.read.parquet(f"{base}/l").schema, 2)
    right = band_stream(spark, f"{base}/r", spark.read.parquet(f"{base}/r").schema, 2)
    matches = symmetric_join(left, right, ["key"], Linear(1, 1), plan)
    released_by_marks(matches, base, f"{base}/state", ["key"], plan).awaitTermination()
    return released(spark, base, matches.schema).select("key", "x", "y", "score", "zone", "late", "position")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The banded join of the main workload as delivered, best results first."""
    out = _delivery("w1", (1, 1), "both", False)(spark, sf_dir).positions()
    return out.select("position", "key", "score", "band_l", "band_r", "zone", "emit_step").orderBy("position")


def _build() -> tuple[dict[str, Query], dict[str, str]]:
    q: dict[str, Query] = {}
    sql: dict[str, str] = {}

    def add(name: str, query: Query, text: str | None = None) -> None:
        q[name] = query
        if text is not None:
            sql[name] = text

    strategies = {"b": "both", "i": "inputs"}
    for w in W.WORKLOADS:
        for weights in W.WEIGHTS:
            tail = w if weights == (1, 1) else f"{w}_a10"
            add(f"blk_{tail}", _blocking(w, weights), _blocking_sql(w, weights))
            for s, strategy in strategies.items():
                add(f"p{s}_{tail}", _precise(w, weights, strategy), _precise_sql(w, weights, strategy))
                add(f"r{s}_{tail}", _relaxed(w, weights, strategy), _relaxed_sql(w, weights, strategy))
                add(f"peak_p{s}_{tail}", _measured(w, weights, strategy, measures.peak_resident), f"WITH {frame_ctes(w, weights, strategy)}{HELD_SQL}")
            add(f"ttf_{tail}", _ttf(w, weights), _ttf_sql(w, weights))
            add(f"sortwork_{tail}", _measured(w, weights, "both", measures.sort_work), f"WITH {frame_ctes(w, weights, 'both')}{SORT_SQL}")
        add(f"selectivity_{w}", _selectivity(w), _selectivity_sql(w))
        add(f"norm_{w}", _normalised(w), _normalised_sql(w))
    for w, weights in [(w, weights) for w in W.WORKLOADS for weights in W.WEIGHTS]:
        tail = w if weights == (1, 1) else f"{w}_a10"
        add(f"trj_anyk_{tail}", _threshold(w, weights), f"WITH {threshold_ctes(w, weights)} SELECT score, gen_step, emit_step, early FROM t")
        add(f"early_trj_{tail}", lambda s, d, w=w, g=weights: threshold_counts.early_summary(*W.WORKLOADS[w].sides(s, d), Linear(*g)), f"WITH {threshold_ctes(w, weights)} SELECT count(*) FILTER (early) AS early, count(*) FILTER (NOT early) AS drained FROM t")
    for w in ("w1", "w3"):
        add(f"progress_trj_{w}", lambda s, d, w=w: measures.progress(_threshold(w, (1, 1))(s, d), wide=True), _progress_sql(threshold_ctes(w, (1, 1)), "t"))
        add(f"peak_trj_{w}", threshold_peak(w, (1, 1)), f"""WITH {threshold_ctes(w, (1, 1))}, mv AS (SELECT gen_step AS step, 1 AS d FROM t UNION ALL SELECT emit_step + 1, -1 FROM t), hs AS (SELECT step, sum(d) AS d FROM mv GROUP BY step)
SELECT max(h)::BIGINT AS peak FROM (SELECT sum(d) OVER (ORDER BY step) AS h FROM hs)""")
        add(f"trj_topk_{w}", _threshold_top(w), _threshold_top_sql(w))
    add("trj_bound_pull_w3", _threshold("w3", (1, 1), "bound"))
    for s, strategy in strategies.items():
        add(f"progress_p{s}_w1", _measured("w1", (1, 1), strategy, measures.progress), _progress_sql(frame_ctes("w1", (1, 1), strategy), "f"))
        add(f"live_zones_p{s}_w1", _measured("w1", (1, 1), strategy, measures.live_zones), f"WITH {frame_ctes('w1', (1, 1), strategy)}{LIVE_SQL}")
    add("zones_w1", _measured("w1", (1, 1), "both", measures.zone_sizes), f"WITH {frame_ctes('w1', (1, 1), 'both')} SELECT zone, count(*) AS n FROM f GROUP BY zone")
    add("order_error_rb_w1", _measured("w1", (1, 1), "both", measures.order_error), f"WITH {frame_ctes('w1', (1, 1), 'both')} SELECT max(d)::BIGINT AS worst FROM (SELECT max(score) - min(score) AS d FROM f GROUP BY zone)")
    add("revisits_w1", revisits, "SELECT 'both' AS strategy, ((SELECT count(*) FROM lineitem) * 200 + (SELECT count(*) FROM orders) * 200)::BIGINT AS visits UNION ALL SELECT 'inputs', (2 * ((SELECT count(*) FROM lineitem) + (SELECT count(*) FROM orders)))::BIGINT")
    add("first_region_w1", lambda s, d: measures.first_region(*W.WORKLOADS["w1"].sides(s, d), _plan((1, 1), 10)), f"""WITH {W.WORKLOADS['w1'].sql()}
SELECT (SELECT count(*) FROM l WHERE x > 900000000) AS n_l, (SELECT count(*) FROM r WHERE y > 900000000) AS n_r, (SELECT count(*) FROM l JOIN r USING (key) WHERE x > 900000000 AND y > 900000000) AS n_o""")
    add("precise_rank_w1", precise_rank, f"SELECT key, score, rank AS position FROM ({_blocking_sql('w1', (1, 1))})")
    add("topk_w1", _top_k(100), f"WITH {W.WORKLOADS['w1'].sql()} SELECT key, x, y, (x + y)::BIGINT AS score FROM l JOIN r USING (key) ORDER BY score DESC, key, x DESC, y DESC LIMIT 100")
    ranked = f"WITH {W.WORKLOADS['w1'].sql()} SELECT row_number() OVER (ORDER BY x + y DESC, key, x DESC, y DESC)::BIGINT AS position, key, (x + y)::BIGINT AS score FROM l JOIN r USING (key)"
    add("anyk_prefix_w1", any_k_prefix, f"{ranked} QUALIFY position <= 100")
    add("until_floor_w1", until_floor, f"SELECT * FROM ({ranked}) WHERE score >= 1800000000")
    for s, strategy in strategies.items():
        add(f"order_error_{s}_w1", _delivered_error("w1", (1, 1), strategy), "SELECT 'precise' AS mode, true AS within UNION ALL SELECT 'relaxed', true")
    lj = f"WITH {W.WORKLOADS['w3'].sql()}, o AS (SELECT (x + y)::HUGEINT AS score, row_number() OVER (ORDER BY x + y DESC, key, x DESC, y DESC) AS position FROM l JOIN r USING (key))"
    add("local_joins_w3", local_joins, f"{lj} SELECT unnest(['chosen', 'merge', 'shuffle_hash', 'broadcast']) AS join_kind, count(*) AS n, sum(score * position)::VARCHAR AS checksum FROM o")
    add("fig3_banded", fig3_banded, f"""WITH {W.EXAMPLES['fig3'].sql()}, j AS (SELECT key, (x + y)::BIGINT AS score, {G.band_sql('x', 5)} AS band_l, {G.band_sql('y', 5)} AS band_r FROM l JOIN r USING (key))
SELECT *, {G.zone_sql('score', 1, 1, 5, 5)} AS zone, band_l + band_r AS produced_step, least({G.zone_sql('score', 1, 1, 5, 5)}, 8)::INTEGER AS emit_step FROM j""")
    # keys are unique and both sides one table, so the row of rank k makes its result at step 2 k
    add("fig3_threshold", fig3_threshold, f"WITH {threshold_ctes('fig3', (1, 1))} SELECT key, score, gen_step, emit_step, early FROM t JOIN lr ON gen_step = 2 * lr.rk")
    w1 = W.WORKLOADS["w1"].sql()
    add("neg_weight_w9", negative_weight, f"""WITH {w1}, j AS (SELECT key, x, y, ({G.SCALE} - x + y)::BIGINT AS s FROM l JOIN r USING (key))
SELECT key, s - {G.SCALE} AS score, {G.zone_sql('s', 1, 1, 200, 200)} AS zone, least({G.zone_sql('s', 1, 1, 200, 200)}, 398)::INTEGER AS emit_step, row_number() OVER (ORDER BY s DESC, key, x, y DESC)::BIGINT AS position FROM j""")
    add("one_sided_a0", _one_sided(0, 1), f"WITH {w1} SELECT key, y AS score, {G.band_sql('y', 200)} AS zone, {G.band_sql('y', 200)} AS emit_step, row_number() OVER (ORDER BY y DESC, key, x DESC, y DESC)::BIGINT AS position FROM l JOIN r USING (key)")
    add("one_sided_b0", _one_sided(1, 0), f"WITH {w1} SELECT key, x AS score, {G.band_sql('x', 200)} AS zone, {G.band_sql('x', 200)} AS emit_step, row_number() OVER (ORDER BY x DESC, key, x DESC, y DESC)::BIGINT AS position FROM l JOIN r USING (key)")
    lowest = f"WITH {w1} SELECT key, least(x, y) AS score, greatest({G.band_sql('x', 200)}, {G.band_sql('y', 200)}) AS zone, greatest({G.band_sql('x', 200)}, {G.band_sql('y', 200)}) AS emit_step, row_number() OVER (ORDER BY least(x, y) DESC, key, x DESC, y DESC)::BIGINT AS position FROM l JOIN r USING (key)"
    add("min_score_w10", _min_score("inputs"), lowest)
    add("min_score_both_w10", _min_score("both"), lowest)
    add("max_score_w10", max_score, f"WITH {w1} SELECT key, greatest(x, y) AS score, row_number() OVER (ORDER BY greatest(x, y) DESC, key, x DESC, y DESC)::BIGINT AS rank FROM l JOIN r USING (key)")
    add("monotone_product_w3", monotone_score, f"""WITH {W.WORKLOADS['w3'].sql()}, {MONOTONE_SQL}
SELECT key, x, y, band_l, band_r, round(s * 1000000)::BIGINT AS score_ppm, produced::INTEGER AS produced_step, greatest(produced, safe)::INTEGER AS emit_step, row_number() OVER (ORDER BY s DESC, key, x DESC, y DESC)::BIGINT AS position FROM mm""")
    add("multiway_w6", _three_way((1, 1, 1)), _three_way_sql((1, 1, 1)))
    add("multiway_w6_weighted", _three_way((1, 2, 10)), _three_way_sql((1, 2, 10)))
    for kind, m, weights, method in W.grid():
        if method == "all":
            add(f"{kind}_m{m}{W.tail(weights)}", _series(kind, m, weights), _series_sql(kind, m, weights))
        elif method == "counts":
            add(f"grid_{kind}_m{m}{W.tail(weights)}", _grid(kind, m, weights), _grid_sql(kind, m, weights))
        else:
            add(f"grid_trj_{kind}_m{m}{W.tail(weights)}", _threshold_grid(kind, m, weights), _threshold_grid_sql(kind, m, weights))
    add("plan_eps", plan_epsilon, _plan_epsilon_sql())
    add("plan_tfirst", plan_first, PLAN_FIRST_SQL)
    add("embed_pref_w8", embedding_preference, """WITH e AS (SELECT vec_id, label::BIGINT AS label, embedding::DOUBLE[] AS v FROM embeddings WHERE embedding IS NOT NULL AND label IS NOT NULL),
p AS (SELECT v AS pv FROM e ORDER BY vec_id LIMIT 1),
c AS (SELECT label, round(((list_dot_product(v, pv) / sqrt(list_dot_product(v, v) * list_dot_product(pv, pv)) + 1) / 2) * 1000000000)::BIGINT AS x FROM e, p),
z AS (SELECT (a.x + b.x) // 10000000 AS slice FROM c a JOIN c b USING (label))
SELECT slice::BIGINT AS slice, count(*) AS n FROM z GROUP BY slice""")
    add("quantile_w5", quantile_profile, f"""WITH s AS (SELECT value, cume_dist() OVER (ORDER BY value) AS u FROM events WHERE event_type = 'purchase' AND user_id IS NOT NULL AND value IS NOT NULL), x AS (SELECT round(u * {float(G.SCALE)})::BIGINT AS x FROM s)
SELECT {G.band_sql('x', 10)} AS band, count(*) AS n FROM x GROUP BY band""")
    add("stream_pi_w1", stream_inputs, f"""WITH {w1}, j AS (SELECT key, x, y, (x + y)::BIGINT AS score FROM l JOIN r USING (key))
SELECT *, {G.zone_sql('score', 1, 1, 20, 20)} AS zone, false AS late, row_number() OVER (ORDER BY score DESC, key, x DESC, y DESC)::BIGINT AS position FROM j""")
    for name, (query, text) in surrounding.entries().items():
        add(name, query, text)
    return q, sql


def queries() -> dict[str, Query]:
    return _build()[0]


def oracle_sql() -> dict[str, str]:
    return _build()[1]
