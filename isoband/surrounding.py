"""Operators around the joins, each as a query with its SQL: what users of scored results filter, group, rank and join with."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from isoband import workloads as W
from isoband.functions import geometry as G
from isoband.functions import sql as table_functions
from isoband.functions.scores import Linear
from isoband.operators import banded, joins, ranking
from isoband.operators.scored import scored_relation, scored_sql
from isoband.plans.planner import BandPlan
from isoband.sources import table

Entry = tuple[Callable[[SparkSession, str], DataFrame], str | None]

EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def _t(name: str):
    return lambda spark, sf_dir: table(spark, sf_dir, name)


def semi_prefilter(spark, d):
    l, r = banded.dangling_free(*W.WORKLOADS["w5"].sides(spark, d))
    return l.df.agg(F.count("*").alias("n_l"), F.sum("x").alias("sum_x")).crossJoin(r.df.agg(F.count("*").alias("n_r"), F.sum("y").alias("sum_y")))


def anti_customers(spark, d):
    return table(spark, d, "customer").join(table(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey", "c_name")


def outer_labels(spark, d):
    return table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels"), "doc_id", "full_outer").groupBy("lang").agg(F.count("quality").alias("labelled"), F.count("*").alias("n"))


def top_per_nation(spark, d):
    l, r = W.WORKLOADS["w3"].sides(spark, d)
    out = l.df.join(r.df, "key").withColumn("score", F.col("x") + F.col("y"))
    w = Window.partitionBy("key").orderBy(F.desc("score"), F.desc("x"), F.desc("y"))
    return out.withColumn("rk", F.row_number().over(w)).where("rk <= 3").select("key", "x", "y", "score", F.col("rk").cast("long").alias("rk"))


def recency(spark, d):
    o = table(spark, d, "orders").withColumn("micros", F.unix_micros(F.col("o_orderdate").cast("timestamp")))
    return scored_relation(o, {"key": "o_orderkey"}, "micros", pref="x").df.groupBy((F.col("key") % 10).alias("k")).agg(F.sum("x").alias("total"))


def json_preference(spark, d):
    e = table(spark, d, "events").withColumn("k", F.get_json_object("props", "$.k").cast("double"))
    return scored_relation(e, {"key": "user_id"}, "k").df.groupBy("key").agg(F.count("*").alias("n"), F.sum("x").alias("total"))


def rollup_zones(spark, d):
    l, r = W.WORKLOADS["w3"].sides(spark, d)
    f = banded.joined(l, r, Linear(1, 1), BandPlan(1, 1, 20, 20))
    out = f.rollup("band_l", "band_r").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n"))
    return out.select(F.coalesce("band_l", F.lit(-1)).alias("band_l"), F.coalesce("band_r", F.lit(-1)).alias("band_r"), "gid", "n")


def cube_events(spark, d):
    return table(spark, d, "events").withColumn("m", F.month("ts")).cube("event_type", "m").agg(F.count("*").alias("n")).select("event_type", F.coalesce("m", F.lit(0)).alias("m"), "n")


def pivot_event_types(spark, d):
    """Events of every user by every type; the types are named so that the columns do not depend on the rows."""
    wide = table(spark, d, "events").groupBy("user_id").pivot("event_type", EVENT_TYPES).agg(F.count("event_id"))
    return wide.select("user_id", *[F.coalesce(F.col(c), F.lit(0)).alias(f"n_{c}") for c in EVENT_TYPES])


def unpivot_parts(spark, d):
    p = table(spark, d, "part").select("p_partkey", F.col("p_size").cast("long").alias("size"), F.round("p_retailprice").cast("long").alias("price"))
    return p.unpivot("p_partkey", ["size", "price"], "name", "value")


def as_of_events(spark, d):
    e = table(spark, d, "events")
    clicks = e.where("event_type = 'click'").select("event_id", "user_id", "ts")
    views = e.where("event_type = 'view'").select("user_id", F.col("ts").alias("seen"), F.col("event_id").alias("view_id"))
    return joins.as_of(clicks, views, ["user_id"], "ts", "seen", ["view_id"]).select("event_id", F.coalesce("view_id", F.lit(-1)).alias("view_id"))


def range_prices(spark, d):
    tiers = spark.createDataFrame([(k, float(k * 50_000), float((k + 1) * 50_000)) for k in range(12)], "tier int, lo double, hi double")
    return joins.range_join(table(spark, d, "orders").select("o_totalprice"), F.col("o_totalprice"), tiers, "lo", "hi", 50_000.0).groupBy("tier").agg(F.count("*").alias("n"))


def theta_nations(spark, d):
    """Nations whose suppliers hold more than those of another nation: 25 rows a side at any size, a nested-loop join."""
    held = table(spark, d, "supplier").groupBy("s_nationkey").agg(F.sum(F.round(F.col("s_acctbal") * 100).cast("long")).alias("cents"))
    a, b = held.alias("a"), F.broadcast(held).alias("b")
    return a.join(b, F.col("a.cents") > F.col("b.cents")).groupBy(F.col("a.s_nationkey").alias("s_nationkey")).agg(F.count("*").alias("n"))


def theta_suppliers(spark, d):
    """Customers above each supplier's balance, all rows of both sides: one merged running count, no pairs."""
    s, c = table(spark, d, "supplier").select("s_suppkey", "s_acctbal"), table(spark, d, "customer")
    above = ranking.count_above(c, "c_acctbal", s, "s_acctbal", "n")
    return s.join(above, "s_acctbal").where("n > 0").groupBy("s_suppkey").agg(F.sum("n").alias("n"))


def interval_zones(spark, d):
    l, r = W.WORKLOADS["w3"].sides(spark, d)
    f = banded.joined(l, r, Linear(1, 1), BandPlan(1, 1, 20, 20), strategy="inputs")
    spans = f.groupBy("zone").agg(F.min("produced_step").alias("a"), F.max("emit_step").alias("z"))
    steps = spark.range(39).select(F.col("id").cast("int").alias("step"))
    return joins.interval_join(steps, "step", spans, "a", "z", 8).groupBy("step").agg(F.count("*").alias("live"))


def self_pairs(spark, d):
    e = table(spark, d, "events").where("event_type = 'purchase'").select("user_id", "event_id")
    return e.alias("a").join(e.alias("b"), (F.col("a.user_id") == F.col("b.user_id")) & (F.col("a.event_id") < F.col("b.event_id"))).groupBy(F.col("a.user_id").alias("user_id")).agg(F.count("*").alias("pairs"))


def window_analytics(spark, d):
    w = Window.partitionBy("s_nationkey").orderBy(F.desc("s_acctbal"), "s_suppkey")
    return table(spark, d, "supplier").select(
        "s_suppkey", F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("drk"), F.ntile(4).over(w).cast("long").alias("quarter"),
        F.coalesce(F.lag("s_suppkey").over(w), F.lit(-1)).alias("before"), F.coalesce(F.lead("s_suppkey").over(w), F.lit(-1)).alias("after"), F.first("s_suppkey").over(w).alias("best"),
        F.coalesce(F.nth_value("s_suppkey", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)), F.lit(-1)).alias("second"),
    )


def range_frame(spark, d):
    l, r = W.WORKLOADS["w3"].sides(spark, d)
    f = l.df.join(r.df, "key").select("key", (F.col("x") + F.col("y")).alias("score"))
    w = Window.partitionBy("key").orderBy("score").rangeBetween(-10_000_000, 0)
    return f.withColumn("near", F.count("*").over(w)).groupBy("key").agg(F.sum("near").alias("near"))


def set_operations(spark, d):
    a, b = table(spark, d, "customer").select(F.col("c_nationkey").alias("k")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))
    n = lambda df, name: df.agg(F.lit(name).alias("op"), F.count("*").alias("n"))
    return n(a.union(b), "union_all").union(n(a.union(b).distinct(), "union")).union(n(a.intersect(b), "intersect")).union(n(a.exceptAll(b), "except_all")).union(n(a.intersectAll(b), "intersect_all"))


def statistics(spark, d):
    return table(spark, d, "orders").groupBy("o_orderpriority").agg(
        F.count("*").alias("n"), F.countDistinct("o_custkey").alias("customers"), F.round(F.avg("o_totalprice")).cast("long").alias("mean"),
        F.round(F.stddev_samp("o_totalprice")).cast("long").alias("sd"), F.round(F.percentile("o_totalprice", F.lit(0.5))).cast("long").alias("median"),
        F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"), F.count_if(F.col("o_totalprice") > 200_000).alias("dear"), F.bool_and(F.col("o_totalprice") > 0).alias("positive"),
    )


def strings_and_dates(spark, d):
    c = table(spark, d, "customer")
    return c.select(
        "c_custkey", F.upper(F.substring("c_name", 1, 4)).alias("head"), F.regexp_extract("c_name", r"([0-9]+)", 1).alias("number"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("padded"),
        F.concat_ws("-", "c_mktsegment", F.col("c_nationkey").cast("string")).alias("tag"), F.md5(F.col("c_name")).alias("digest"),
    )


def order_months(spark, d):
    return table(spark, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count("*").alias("n")).where("n > 5")


def cell_table(spark, d):
    """Lines of a grid of 20 by 10 cells, from the table function, with the results of the main workload in their cells."""
    table_functions.register(spark)
    l, r = W.WORKLOADS["w1"].sides(spark, d)
    held = banded.joined(l, r, Linear(2, 1), BandPlan(2, 1, 20, 10)).groupBy("band_l", "band_r").agg(F.count("*").alias("held"))
    held.createOrReplaceTempView("isoband_held")
    return spark.sql("SELECT line, CAST(count(*) AS BIGINT) AS n, CAST(sum(coalesce(held, 0)) AS BIGINT) AS results FROM cells(20, 10) LEFT JOIN isoband_held ON i = band_l AND j = band_r GROUP BY line")


def hour_windows(spark, d):
    return table(spark, d, "events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_seconds(F.col("w.start").cast("timestamp")).alias("start"), "event_type", "n")


def sql_text(spark, d):
    for t in ("orders", "customer", "nation"):
        table(spark, d, t).createOrReplaceTempView(f"isoband_{t}")
    return spark.sql(SQL_TEXT.format(p="isoband_"))


def approximations(spark, d):
    """Whether each approximate aggregate lies within its stated error of the exact one, over all orders."""
    o = table(spark, d, "orders")
    got = o.agg(
        F.approx_count_distinct("o_custkey", 0.02).cast("double").alias("distinct"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey", 14)).cast("double").alias("sketch"),
        F.percentile_approx("o_totalprice", 0.9, 10_000).alias("percentile"), F.count_distinct("o_custkey").cast("double").alias("n"), F.percentile("o_totalprice", F.lit(0.9)).alias("p90"),
    )
    near = lambda a, b, share: (F.abs(F.col(a) - F.col(b)) <= F.col(b) * share + 1)
    rows = F.array(*[F.struct(F.lit(name).alias("name"), ok.alias("within")) for name, ok in (("distinct", near("distinct", "n", 0.1)), ("sketch", near("sketch", "n", 0.05)), ("percentile", near("percentile", "p90", 0.01)))])
    return got.select(F.inline(rows))


def map_functions(spark, d):
    """Events of each user as a map from type to count, and what maps can say: entries, values, keys above one."""
    counts = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = counts.groupBy("user_id").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    return m.select(
        "user_id", F.size("m").cast("long").alias("kinds"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda s, v: s + v).alias("n"),
        F.array_join(F.map_keys(F.map_filter("m", lambda k, v: v > 1)), ",").alias("repeated"), F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"),
    )


def offset_page(spark, d):
    """The third page of ten orders, dearest first."""
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(20).limit(10).select("o_orderkey")


def spread_by_udaf(spark, d):
    """A grouped aggregate in pandas: the width of the middle half of each segment's balances, in tenths."""
    @F.pandas_udf("long")
    def middle(v: pd.Series) -> int:
        return int(10 * float(v.quantile(0.75) - v.quantile(0.25)) + 0.5)

    return table(spark, d, "customer").groupBy("c_mktsegment").agg(middle("c_acctbal").alias("tenths"))


def _streamed(operator, mode: str):
    """A query that runs ``operator`` on all events as a stream, to its end."""

    def run(spark, d):
        from isoband.plans.durable import fresh_path
        from isoband.streaming import events as E

        # a pattern, since a stream takes a plain path for a folder
        path, base = f"{d.rstrip('/')}/events.parque[t]", fresh_path(spark, "events")
        events = E.stream_of(spark, path, table(spark, d, "events").schema).withColumn("ts", F.col("ts").cast("timestamp"))
        E.run_to(operator(E, events, spark, d), f"{base}/out", f"{base}/state", mode)
        return spark.read.parquet(f"{base}/out").drop("batch")

    return run


def _seconds(df):
    return df.withColumns({c: F.unix_seconds(F.col(c).cast("timestamp")) for c in ("start", "end")}).drop("total").withColumnRenamed("end", "ended")


stream_windows = _streamed(lambda E, s, spark, d: _seconds(E.windowed(s, "ts", "1 hour", by=("event_type",))), "complete")
stream_sliding = _streamed(lambda E, s, spark, d: _seconds(E.windowed(s, "ts", "2 hours", "1 hour")), "complete")
stream_sessions = _streamed(lambda E, s, spark, d: _seconds(E.sessions(s, "ts", "6 hours", "user_id")), "complete")
stream_dedup = _streamed(lambda E, s, spark, d: E.once_within(s, "ts", ["user_id", "event_type"], "20000 days").select("user_id", "event_type"), "append")
stream_static = _streamed(lambda E, s, spark, d: E.enriched(s.select("event_id", "user_id"), table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), ["user_id"]).select("event_id", F.coalesce("c_mktsegment", F.lit("none")).alias("segment")), "append")
stream_state = _streamed(lambda E, s, spark, d: E.best_so_far(s.select("user_id", "value"), "user_id", "value").select("user_id", "n", F.round(F.col("best") * 100).cast("long").alias("best")), "update")


SQL_TEXT = """WITH big AS (SELECT o_custkey, count(*) AS n FROM {p}orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM {p}orders) GROUP BY o_custkey)
SELECT n_name, CAST(sum(n) AS BIGINT) AS big_orders FROM big JOIN {p}customer ON o_custkey = c_custkey JOIN {p}nation ON c_nationkey = n_nationkey GROUP BY n_name"""


def entries() -> dict[str, Entry]:
    w1, w3, w5 = (W.WORKLOADS[w].sql() for w in ("w1", "w3", "w5"))
    return {
        "semi_prefilter": (semi_prefilter, f"WITH {w5} SELECT (SELECT count(*) FROM l SEMI JOIN r USING (key)) AS n_l, (SELECT sum(x)::BIGINT FROM l SEMI JOIN r USING (key)) AS sum_x, (SELECT count(*) FROM r SEMI JOIN l USING (key)) AS n_r, (SELECT sum(y)::BIGINT FROM r SEMI JOIN l USING (key)) AS sum_y"),
        "anti_customers": (anti_customers, "SELECT c_custkey, c_name FROM customer ANTI JOIN orders ON c_custkey = o_custkey"),
        "outer_labels": (outer_labels, "SELECT lang, count(quality) AS labelled, count(*) AS n FROM documents FULL JOIN labels USING (doc_id) GROUP BY lang"),
        "topk_per_nation": (top_per_nation, f"WITH {w3} SELECT key, x, y, x + y AS score, row_number() OVER (PARTITION BY key ORDER BY x + y DESC, x DESC, y DESC) AS rk FROM l JOIN r USING (key) QUALIFY rk <= 3"),
        "recency_pref": (recency, f"SELECT key % 10 AS k, sum(x)::BIGINT AS total FROM ({scored_sql('orders', {'key': 'o_orderkey'}, 'epoch_us(o_orderdate)')}) GROUP BY k"),
        "json_pref_events": (json_preference, f"SELECT key, count(*) AS n, sum(x)::BIGINT AS total FROM ({scored_sql('events', {'key': 'user_id'}, 'CAST(props ->> ' + chr(39) + '$.k' + chr(39) + ' AS DOUBLE)')}) GROUP BY key"),
        "rollup_zones": (rollup_zones, f"WITH {w3}, f AS (SELECT least(((1000000000 - x) * 20) // 1000000000, 19)::INTEGER AS band_l, least(((1000000000 - y) * 20) // 1000000000, 19)::INTEGER AS band_r FROM l JOIN r USING (key)) SELECT coalesce(bl, -1) AS band_l, coalesce(br, -1) AS band_r, gid, n FROM (SELECT band_l AS bl, band_r AS br, grouping_id(band_l, band_r)::BIGINT AS gid, count(*) AS n FROM f GROUP BY ROLLUP (band_l, band_r))"),
        "cube_events": (cube_events, "SELECT event_type, coalesce(mm, 0) AS m, n FROM (SELECT event_type, mm, count(*) AS n FROM (SELECT event_type, month(ts)::INTEGER AS mm FROM events) GROUP BY CUBE (event_type, mm))"),
        "pivot_event_types": (pivot_event_types, f"SELECT user_id, {', '.join(f'count(*) FILTER (event_type = {chr(39)}{c}{chr(39)}) AS n_{c}' for c in EVENT_TYPES)} FROM events GROUP BY user_id"),
        "unpivot_parts": (unpivot_parts, "SELECT p_partkey, 'size' AS name, p_size::BIGINT AS value FROM part UNION ALL SELECT p_partkey, 'price', round(p_retailprice)::BIGINT FROM part"),
        "asof_events": (as_of_events, "WITH v AS (SELECT user_id, ts, max(event_id) AS view_id FROM events WHERE event_type = 'view' GROUP BY user_id, ts) SELECT c.event_id, coalesce(v.view_id, -1) AS view_id FROM (SELECT * FROM events WHERE event_type = 'click') c ASOF LEFT JOIN v ON c.user_id = v.user_id AND c.ts >= v.ts"),
        "range_prices": (range_prices, "SELECT tier::INTEGER AS tier, count(*) AS n FROM (SELECT floor(o_totalprice / 50000) AS tier FROM orders) WHERE tier BETWEEN 0 AND 11 GROUP BY tier"),
        "theta_nations": (theta_nations, "WITH h AS (SELECT s_nationkey, sum(round(s_acctbal * 100)::BIGINT) AS cents FROM supplier GROUP BY s_nationkey) SELECT a.s_nationkey, count(*) AS n FROM h a JOIN h b ON a.cents > b.cents GROUP BY a.s_nationkey"),
        "theta_suppliers": (theta_suppliers, "SELECT s_suppkey, count(*) AS n FROM supplier JOIN customer ON s_acctbal < c_acctbal GROUP BY s_suppkey"),
        "interval_zones": (interval_zones, f"WITH {w3}, f AS (SELECT least(((2000000000 - (x + y)) * 20) // 1000000000, 39)::INTEGER AS zone, greatest(least(((1000000000 - x) * 20) // 1000000000, 19), least(((1000000000 - y) * 20) // 1000000000, 19))::INTEGER AS p FROM l JOIN r USING (key)), s AS (SELECT zone, min(p) AS a, max(least(zone, 38)) AS z FROM f GROUP BY zone) SELECT step::INTEGER AS step, count(*) AS live FROM (SELECT unnest(range(39)) AS step) JOIN s ON step BETWEEN a AND z GROUP BY step"),
        "self_pairs": (self_pairs, "SELECT a.user_id, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id WHERE a.event_type = 'purchase' AND b.event_type = 'purchase' GROUP BY a.user_id"),
        "window_analytics": (window_analytics, "SELECT s_suppkey, rank() OVER w AS rk, dense_rank() OVER w AS drk, ntile(4) OVER w AS quarter, coalesce(lag(s_suppkey) OVER w, -1) AS before, coalesce(lead(s_suppkey) OVER w, -1) AS after, first_value(s_suppkey) OVER w AS best, coalesce(nth_value(s_suppkey, 2) OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), -1) AS second FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey)"),
        "range_frame": (range_frame, f"WITH {w3} SELECT key, sum(near)::BIGINT AS near FROM (SELECT key, count(*) OVER (PARTITION BY key ORDER BY x + y RANGE BETWEEN 10000000 PRECEDING AND CURRENT ROW) AS near FROM l JOIN r USING (key)) GROUP BY key"),
        "set_operations": (set_operations, """WITH a AS (SELECT c_nationkey AS k FROM customer), b AS (SELECT s_nationkey AS k FROM supplier)
SELECT 'union_all' AS op, count(*) AS n FROM (SELECT k FROM a UNION ALL SELECT k FROM b) UNION ALL SELECT 'union', count(*) FROM (SELECT k FROM a UNION SELECT k FROM b) UNION ALL SELECT 'intersect', count(*) FROM (SELECT k FROM a INTERSECT SELECT k FROM b)
UNION ALL SELECT 'except_all', count(*) FROM (SELECT k FROM a EXCEPT ALL SELECT k FROM b) UNION ALL SELECT 'intersect_all', count(*) FROM (SELECT k FROM a INTERSECT ALL SELECT k FROM b)"""),
        "score_statistics": (statistics, "SELECT o_orderpriority, count(*) AS n, count(DISTINCT o_custkey) AS customers, round(avg(o_totalprice))::BIGINT AS mean, round(stddev_samp(o_totalprice))::BIGINT AS sd, round(quantile_cont(o_totalprice, 0.5))::BIGINT AS median, max_by(o_orderkey, {'a': o_totalprice, 'b': o_orderkey}) AS dearest, count(*) FILTER (o_totalprice > 200000) AS dear, bool_and(o_totalprice > 0) AS positive FROM orders GROUP BY o_orderpriority"),
        "strings_and_keys": (strings_and_dates, "SELECT c_custkey, upper(substr(c_name, 1, 4)) AS head, regexp_extract(c_name, '([0-9]+)', 1) AS number, lpad(c_custkey::VARCHAR, 8, '0') AS padded, c_mktsegment || '-' || c_nationkey::VARCHAR AS tag, md5(c_name) AS digest FROM customer"),
        "order_months": (order_months, "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY y, m HAVING count(*) > 5"),
        "udtf_cells": (cell_table, f"WITH {w1}, h AS (SELECT {G.band_sql('x', 20)} AS bl, {G.band_sql('y', 10)} AS br, count(*) AS held FROM l JOIN r USING (key) GROUP BY bl, br), c AS (SELECT i, j FROM (SELECT unnest(range(20)) AS i), (SELECT unnest(range(10)) AS j)) SELECT (i + j)::INTEGER AS line, count(*) AS n, sum(coalesce(held, 0))::BIGINT AS results FROM c LEFT JOIN h ON i = bl AND j = br GROUP BY line"),
        "hour_windows": (hour_windows, "SELECT epoch(date_trunc('hour', ts))::BIGINT AS start, event_type, count(*) AS n FROM events GROUP BY ALL"),
        "sql_text": (sql_text, SQL_TEXT.format(p="")),
        "approximate_aggregates": (approximations, "SELECT unnest(['distinct', 'sketch', 'percentile']) AS name, true AS within"),
        "map_functions": (map_functions, "WITH c AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) SELECT user_id, count(*) AS kinds, sum(n)::BIGINT AS n, coalesce(string_agg(event_type, ',' ORDER BY event_type) FILTER (n > 1), '') AS repeated, coalesce(max(n) FILTER (event_type = 'click'), 0)::BIGINT AS clicks FROM c GROUP BY user_id"),
        "offset_page": (offset_page, "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 20"),
        "udaf_spread": (spread_by_udaf, "SELECT c_mktsegment, floor(10 * (quantile_cont(c_acctbal, 0.75) - quantile_cont(c_acctbal, 0.25)) + 0.5)::BIGINT AS tenths FROM customer GROUP BY c_mktsegment"),
        "stream_windows": (stream_windows, "SELECT epoch(date_trunc('hour', ts))::BIGINT AS start, epoch(date_trunc('hour', ts))::BIGINT + 3600 AS ended, event_type, count(*) AS n FROM events GROUP BY ALL"),
        "stream_sliding": (stream_sliding, "SELECT s AS start, s + 7200 AS ended, count(*) AS n FROM (SELECT epoch(date_trunc('hour', ts))::BIGINT - 3600 * unnest([0, 1]) AS s FROM events) GROUP BY s"),
        "stream_sessions": (stream_sessions, "WITH o AS (SELECT user_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w >= 21600000000 THEN 1 ELSE 0 END AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY t) AS k FROM o) SELECT user_id, (min(t) // 1000000)::BIGINT AS start, ((max(t) + 21600000000) // 1000000)::BIGINT AS ended, count(*) AS n FROM g GROUP BY user_id, k"),
        "stream_dedup": (stream_dedup, "SELECT DISTINCT user_id, event_type FROM events"),
        "stream_static": (stream_static, "SELECT event_id, coalesce(c_mktsegment, 'none') AS segment FROM events LEFT JOIN customer ON user_id = c_custkey"),
        "stream_state": (stream_state, "SELECT user_id, count(*) AS n, round(max(value) * 100)::BIGINT AS best FROM events GROUP BY user_id"),
    }
