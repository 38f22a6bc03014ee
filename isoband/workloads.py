"""The experiment workloads on the given tables, and the three scaled series."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, band, floor_div
from isoband.operators.scored import Scored, scored_relation, scored_sql
from isoband.sources import table

STEP = 7919
WEIGHTS = ((1, 1), (10, 1))
SERIES = ("e1", "e2", "e3")
MULTIPLES = (1, 4, 16, 64)
#: Bands per unit of weight in the published setting: 200 / 200 for (1, 1), 2000 / 200 for (10, 1).
PER_UNIT = 200
EPSILON = 0.01


@dataclass(frozen=True)
class Workload:
    """Two sides as (table or filter, key expressions, preference expression), in text that Spark and DuckDB share."""

    left: tuple[str, dict[str, str], str]
    right: tuple[str, dict[str, str], str]

    @property
    def keys(self) -> tuple[str, ...]:
        return tuple(self.left[1])

    def sides(self, spark: SparkSession, sf_dir: str, left_direction: str = "desc") -> tuple[Scored, Scored]:
        return (
            scored_relation(_source(spark, sf_dir, self.left[0]), {k: F.expr(e) for k, e in self.left[1].items()}, F.expr(self.left[2]), pref="x", direction=left_direction),
            scored_relation(_source(spark, sf_dir, self.right[0]), {k: F.expr(e) for k, e in self.right[1].items()}, F.expr(self.right[2]), pref="y"),
        )

    def sql(self) -> str:
        """CTEs l (keys, x) and r (keys, y)."""
        src = lambda s: SOURCES_SQL.get(s, s)
        return f"l AS ({scored_sql(src(self.left[0]), self.left[1], self.left[2], 'x')}), r AS ({scored_sql(src(self.right[0]), self.right[1], self.right[2], 'y')})"


SOURCES_SQL = {
    "pairs": "(SELECT l_partkey, l_suppkey, sum(l_quantity) AS available FROM lineitem GROUP BY l_partkey, l_suppkey)",
    "purchases": "(SELECT * FROM events WHERE event_type = 'purchase')",
    "clicks": "(SELECT * FROM events WHERE event_type = 'click')",
}


def _source(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name == "pairs":
        return table(spark, sf_dir, "lineitem").groupBy("l_partkey", "l_suppkey").agg(F.sum("l_quantity").alias("available"))
    if name == "purchases":
        return table(spark, sf_dir, "events").where("event_type = 'purchase'")
    if name == "clicks":
        return table(spark, sf_dir, "events").where("event_type = 'click'")
    return table(spark, sf_dir, name)


WORKLOADS = {
    "w1": Workload(("lineitem", {"key": "l_orderkey"}, "l_extendedprice"), ("orders", {"key": "o_orderkey"}, "o_totalprice")),
    "w2": Workload(("lineitem", {"key1": "l_partkey", "key2": "l_suppkey"}, "l_discount"), ("pairs", {"key1": "l_partkey", "key2": "l_suppkey"}, "available")),
    "w3": Workload(("supplier", {"key": "CAST(s_nationkey AS BIGINT)"}, "s_acctbal"), ("customer", {"key": "CAST(c_nationkey AS BIGINT)"}, "c_acctbal")),
    "w4": Workload(("lineitem", {"key": "l_partkey"}, "l_extendedprice"), ("part", {"key": "p_partkey"}, "p_retailprice")),
    "w5": Workload(("purchases", {"key": "user_id"}, "value"), ("clicks", {"key": "user_id"}, "value")),
    "w7": Workload(("documents", {"key": "doc_id"}, "n_chars"), ("labels", {"key": "doc_id"}, "2 * quality - toxic")),
}
#: A table joined with itself, as in the worked example.
EXAMPLES = {"fig3": Workload(("customer", {"key": "c_custkey"}, "c_acctbal"), ("customer", {"key": "c_custkey"}, "c_acctbal"))}


def series(l: Scored, r: Scored, name: str, m: int) -> tuple[Scored, Scored]:
    """The scaled series of one-column-key sides. e1: output times m; e2: inputs times m; e3: both."""
    div = lambda d: F.call_function("div", F.col("key"), F.lit(m)).cast("long")
    if name == "e1":
        return Scored(l.df.withColumn("key", div(l.df)), l.keys, l.pref), Scored(r.df.withColumn("key", div(r.df)), r.keys, r.pref)
    copies = lambda s: s.df.withColumn("_r", F.explode(F.sequence(F.lit(0), F.lit(m - 1)))).withColumn(s.pref, F.greatest(F.col(s.pref) - F.col("_r") * STEP, F.lit(0)))
    lc, rc = copies(l), copies(r)
    if name == "e2":
        lk = (F.col("key") * m + F.col("_r")) * 2 + F.when(F.col("_r") > 0, 1).otherwise(0)
        rk = (F.col("key") * m + F.col("_r")) * 2
    elif name == "e3":
        lk = F.when(F.col("_r") == 0, F.col("key")).otherwise(-(F.col("key") * m + F.col("_r")))
        rk = F.col("key")
    else:
        raise ValueError(f"unknown series {name!r}; known: {SERIES}")
    return Scored(lc.withColumn("key", lk.cast("long")).drop("_r"), l.keys, l.pref), Scored(rc.withColumn("key", rk.cast("long")).drop("_r"), r.keys, r.pref)


def series_pairs(l: Scored, r: Scored, name: str, m: int) -> DataFrame:
    """key, x, y of every match of a scaled series, whose copies are made where they match instead of being shipped.

    e2: left copies after the first have odd keys and right keys are even; a first left copy meets the right copy r only
    if key * m = key' * m + r, so r = 0. e3: every right copy has its row's key, so they are made after the join; a later
    left copy is made if its key lies between the least and greatest right key, others cannot match.
    """
    if name == "e1":
        a, b = series(l, r, name, m)
        return a.df.join(b.df, "key")
    if name == "e2":
        return l.df.join(r.df, "key").withColumn("key", (F.col("key") * m * 2).cast("long"))
    if name != "e3":
        raise ValueError(f"unknown series {name!r}; known: {SERIES}")
    ends = r.df.agg(F.min("key").alias("_lo"), F.max("key").alias("_hi"))
    first, last = F.greatest(F.lit(1), -F.col("_hi") - F.col("key") * m), F.least(F.lit(m - 1), -F.col("_lo") - F.col("key") * m)
    copies = F.when(first <= last, F.concat(F.array(F.lit(0).cast("long")), F.sequence(first, last))).otherwise(F.array(F.lit(0).cast("long")))
    left = l.df.crossJoin(F.broadcast(ends)).withColumn("_r", F.explode(copies))
    left = left.select(F.when(F.col("_r") == 0, F.col("key")).otherwise(-(F.col("key") * m + F.col("_r"))).alias("key"), F.greatest(F.col(l.pref) - F.col("_r") * STEP, F.lit(0).cast("long")).alias(l.pref))
    out = left.join(r.df, "key").withColumn("_r", F.explode(F.sequence(F.lit(0), F.lit(m - 1))))
    return out.withColumn(r.pref, F.greatest(F.col(r.pref) - F.col("_r") * STEP, F.lit(0).cast("long"))).drop("_r")


def series_counts(s: Scored, name: str, m: int) -> DataFrame:
    """pref, n: rows of a side of a scaled series by preference, copied after counting."""
    counts = s.df.groupBy(s.pref).agg(F.count("*").alias("n"))
    if name == "e1":
        return counts
    return counts.withColumn("_r", F.explode(F.sequence(F.lit(0), F.lit(m - 1)))).withColumn(s.pref, F.greatest(F.col(s.pref) - F.col("_r") * STEP, F.lit(0).cast("long"))).drop("_r")


def series_bands(s: Scored, name: str, m: int, p: int) -> DataFrame:
    """step, n: rows of a side of a scaled series by band among ``p``. How many copies of a row fall into a band is known
    from the band's lower edge, so no copy is made and no preference is counted apart."""
    pref, step = F.col(s.pref), F.col("step")
    if name == "e1":
        return s.df.groupBy(band(pref, p).cast("long").alias("step")).agg(F.count("*").alias("n"))
    first, last = band(pref, p).cast("long"), band(F.greatest(pref - (m - 1) * STEP, F.lit(0).cast("long")), p).cast("long")
    # copies up to a band are those above the edge below it; the last band has no such edge
    edge = lambda at: F.call_function("div", (F.lit(p - 1).cast("long") - at) * SCALE, F.lit(p)).cast("long")
    upto = lambda at: F.when(at >= p - 1, F.lit(m)).otherwise(F.least(F.lit(m), F.greatest(F.lit(0), floor_div(pref - edge(at) - 1, STEP) + 1)))
    rows = s.df.select(s.pref, first.alias("first"), F.explode(F.sequence(first, last)).alias("step"))
    here = upto(step) - F.when(step > F.col("first"), upto(step - 1)).otherwise(F.lit(0))
    return rows.groupBy("step").agg(F.sum(here).alias("n"))


def series_sql(name: str, m: int) -> str:
    """CTEs ls (key, x) and rs (key, y) over l and r."""
    if name == "e1":
        return f"ls AS (SELECT key // {m} AS key, x FROM l), rs AS (SELECT key // {m} AS key, y FROM r)"
    lc = f"SELECT *, greatest(x - g * {STEP}, 0) AS xx FROM l, (SELECT unnest(range({m})) AS g)"
    rc = f"SELECT *, greatest(y - g * {STEP}, 0) AS yy FROM r, (SELECT unnest(range({m})) AS g)"
    lk, rk = {
        "e2": (f"2 * (key * {m} + g) + CASE WHEN g > 0 THEN 1 ELSE 0 END", f"2 * (key * {m} + g)"),
        "e3": (f"CASE WHEN g = 0 THEN key ELSE -(key * {m} + g) END", "key"),
    }[name]
    return f"ls AS (SELECT {lk} AS key, xx AS x FROM ({lc})), rs AS (SELECT {rk} AS key, yy AS y FROM ({rc}))"


def tail(weights: tuple[int, int]) -> str:
    return "" if weights == (1, 1) else f"_a{weights[0]}"


def grid() -> list[tuple[str, int, tuple[int, int], str]]:
    """The evaluation grid: series, multiple, weights and what is run on it: ``all`` results by zone, ``counts`` of the
    blocking join and the four banded variants, and the threshold join. At m = 1 the three series are one."""
    cells = [(s, m, w) for s in SERIES for m in MULTIPLES for w in WEIGHTS if m > 1 or s == "e1"]
    return [(*c, method) for c in cells for method in ("all", "counts", "trj")]
