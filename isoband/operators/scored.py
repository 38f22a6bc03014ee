"""Scored relations: a join key, a fixed-point preference and, if wanted, a payload.

Rows with a null key never match and rows with a null, NaN or infinite preference have no place in the order;
both are dropped. A constant preference becomes 1.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, band


@dataclass(frozen=True)
class Scored:
    """A DataFrame with key columns and one preference column in 0..SCALE."""

    df: DataFrame
    keys: tuple[str, ...]
    pref: str

    def with_band(self, p: int, name: str = "band") -> Scored:
        return replace(self, df=self.df.withColumn(name, band(F.col(self.pref), p)))

    def flipped(self) -> Scored:
        return replace(self, df=self.df.withColumn(self.pref, F.lit(SCALE) - F.col(self.pref)))


def scored_relation(
    df: DataFrame, keys: dict[str, Column | str], value: Column | str, *, pref: str = "x", direction: str = "desc", method: str = "minmax", payload: tuple[str, ...] = (),
) -> Scored:
    """Project ``df`` to key columns, preference and payload struct.

    method: ``minmax`` spreads the side's range over [0, 1]; ``given`` takes a value already in [0, 1]; ``quantile``
    takes the share of rows at or below (an opt-in: it changes scores). direction ``asc`` prefers small values.
    """
    col = lambda c: F.col(c) if isinstance(c, str) else c
    base = df.select(*[col(c).alias(k) for k, c in keys.items()], col(value).cast("double").alias("_v"), *([F.struct(*payload).alias("payload")] if payload else []))
    for k in keys:
        base = base.where(F.col(k).isNotNull())
    base = base.where(F.col("_v").isNotNull() & ~F.isnan("_v") & (F.abs("_v") < float("inf")))
    if method == "minmax":
        edge = base.agg(F.min("_v").alias("_lo"), F.max("_v").alias("_hi"))
        base = base.crossJoin(F.broadcast(edge))
        unit = F.when(F.col("_hi") > F.col("_lo"), (F.col("_v") - F.col("_lo")) / (F.col("_hi") - F.col("_lo"))).otherwise(F.lit(1.0))
    elif method == "given":
        unit = F.col("_v")
    elif method == "quantile":
        from isoband.operators.ranking import share_at_or_below

        base = share_at_or_below(base, "_v", "_u")
        unit = F.col("_u")
    else:
        raise ValueError(f"unknown method {method!r}")
    x = F.round(unit * float(SCALE)).cast("long")
    x = F.lit(SCALE) - x if direction == "asc" else x
    return Scored(base.select(*keys, x.alias(pref), *(["payload"] if payload else [])), tuple(keys), pref)


def scored_sql(source: str, keys: dict[str, str], value: str, pref: str = "x", direction: str = "desc") -> str:
    """DuckDB text of the min-max form of :func:`scored_relation`."""
    ks = ", ".join(f"{e} AS {k}" for k, e in keys.items())
    nn = "".join(f" AND ({e}) IS NOT NULL" for e in keys.values())
    unit = "CASE WHEN max(_v) OVER () > min(_v) OVER () THEN (_v - min(_v) OVER ()) / (max(_v) OVER () - min(_v) OVER ()) ELSE 1.0 END"
    x = f"round(({unit}) * {float(SCALE)})::BIGINT"
    x = f"{SCALE} - {x}" if direction == "asc" else x
    return f"SELECT {', '.join(keys)}, {x} AS {pref} FROM (SELECT {ks}, ({value})::DOUBLE AS _v FROM {source}) WHERE _v IS NOT NULL AND NOT isnan(_v) AND abs(_v) < 'infinity'::DOUBLE" + "".join(f" AND {k} IS NOT NULL" for k in keys) + (nn and "")

