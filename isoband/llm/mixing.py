"""Mixing sources to target weights by iterative proportional fitting, with DataFrame functions alone.

Documents fall into cells (source, language, topic) that hold token counts. Raking rescales the cells to the
target marginal of each dimension in turn and repeats the sweep until every marginal is within ``TOLERANCE`` of
its target, or ``SWEEPS`` sweeps are done; the largest gap left is reported in ``residual``. The calibrated weight
of a cell over its tokens is its sampling rate, scaled so that the most wanted cell is kept whole. A document is
drawn by a hash of its id, so the draw does not depend on partitioning and repeats exactly.

Cells are pre-aggregated sums, so a source with a third of all rows costs one row per map task. A sweep is three
windows over the counted cell table, which is cut in the shared folder after each sweep: a window keeps its
input's size estimate, where a join of the table with its own sums would square it. Up to ``BROADCAST_CELLS``
cells lie in one partition; beyond that the windows shuffle cells (not documents). The rates join the documents
by broadcast only within that count; else by a shuffle join.

Targets default to observed shares to the power ``temper``, rescaled to sum to one; given targets are rescaled
over the values that are present. The topic is a column named by ``topic_col``, or found by ``lexicon``: the topic
whose word stems occur most often in the text (ties: the first listed), and the form of the text where none does.

Defined results: null sources, languages and given topics form the cell value ``unknown``; null and empty texts have no tokens
and are kept (they cannot change any weight); cells without tokens keep rate 1; ties and repeated rows are drawn by the same hash, so
repeated ids are kept or dropped together; a target of zero keeps nothing of that value; an empty table gives an
empty result; other columns pass through.
"""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from isoband.llm.common import SPACE, cut

DIMENSIONS = ("source", "lang", "topic")
SWEEPS = 100
TOLERANCE = 1e-6
TEMPER = 0.7
SEED = "mix-1"
BROADCAST_CELLS = 20_000
#: Draws compare integers: a rate is a share of this many slots.
SLOTS = 1 << 40
#: Word stems (a-z) of each topic; a parameter of every function that needs it.
LEXICON = {
    "legal": ("licens", "copyright", "warrant"),
    "computing": ("software", "database", "algorithm"),
    "finance": ("invoice", "payment", "currency"),
    "health": ("patient", "clinic", "therap"),
}


def token_count(text: Column) -> Column:
    """Words of a text: blank-separated runs."""
    t = F.coalesce(text, F.lit(""))
    parts = F.split(t, SPACE)
    return (F.size(parts) - F.when(F.get(parts, F.lit(0)) == "", 1).otherwise(0) - F.when((F.size(parts) > 1) & (F.element_at(parts, -1) == ""), 1).otherwise(0)).cast("long")


def topic_of(text: Column, lexicon: dict[str, tuple[str, ...]] | None = None) -> Column:
    """The topic with most stems in the text; without any, the form of the text: table, brief or prose."""
    lexicon = LEXICON if lexicon is None else lexicon
    t = F.coalesce(text, F.lit(""))
    form = F.when(t.contains(" | "), F.lit("table")).when(F.length(t) < 800, F.lit("brief")).otherwise(F.lit("prose"))
    if not lexicon:
        return form
    stems = [stem for some in lexicon.values() for stem in some]

    def matches(lower: Column) -> Column:
        # most texts hold no stem at all, and a plain search tells that far sooner than the pattern
        some = reduce(or_, [lower.contains(stem) for stem in stems])
        return F.when(some, F.regexp_extract_all(lower, F.lit(_stems(lexicon)), F.lit(1)))

    def best(hits: Column) -> Column:
        counted = [F.struct(F.size(F.filter(hits, _among(some))).alias("n"), F.lit(-k).alias("at"), F.lit(name).alias("topic")) for k, (name, some) in enumerate(lexicon.items())]
        return F.when(F.size(hits) > 0, F.array_max(F.array(*counted))["topic"])

    # arrays of one bind a value to a name, so that it is computed once
    return F.coalesce(F.transform(F.transform(F.array(F.lower(t)), matches), best)[0], form)


def _among(stems: tuple[str, ...]):
    return lambda hit: hit.isin(*stems)


def _stems(lexicon: dict[str, tuple[str, ...]]) -> str:
    return "(?:^|[^a-z])(" + "|".join(s for stems in lexicon.values() for s in stems) + ")"


def _tagged(docs: DataFrame, text_col: str, topic_col: str | None = None, lexicon: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """The documents as one struct column, with cell values and tokens beside it."""
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row")
    named = lambda c: F.coalesce(F.col(f"`{c}`").cast("string"), F.lit("unknown")) if c in docs.columns else F.lit("unknown")
    topic = named(topic_col) if topic_col else topic_of(F.col(f"`{text_col}`"), lexicon)
    return docs.select(whole, named("source").alias("_source"), named("lang").alias("_lang"), topic.alias("_topic"), token_count(F.col(f"`{text_col}`")).alias("_tokens"))


def _goal(dim: str, given: dict[str, float] | None, temper: float) -> Column:
    """Unscaled target of a cell's value of ``dim``; ``_t_<dim>`` holds the value's tokens."""
    if given is None:
        return F.pow(F.col(f"_t_{dim}").cast("double"), F.lit(temper))
    at = F.create_map(*[F.lit(x) for kv in given.items() for x in kv])
    return F.coalesce(F.try_element_at(at, F.col(dim)).cast("double"), F.lit(0.0))


def _with_goals(cells: DataFrame, targets: dict[str, dict[str, float]], temper: float) -> DataFrame:
    """``cells`` with goal_<dim>: the share that the value of each dimension shall have, over the values present."""
    out = cells
    for d in DIMENSIONS:
        per = Window.partitionBy(d)
        out = out.withColumn(f"_t_{d}", F.sum("tokens").over(per)).withColumn("_s", _goal(d, targets.get(d), temper))
        # every value counts once: its first cell carries the share
        first = F.row_number().over(per.orderBy(*[x for x in DIMENSIONS if x != d])) == 1
        out = out.withColumn("_one", F.when(first, F.col("_s")).otherwise(0.0))
        total = F.sum("_one").over(Window.partitionBy(F.lit(0)))
        out = out.withColumn("_all", total).withColumn(f"goal_{d}", F.when(F.col("_all") > 0, F.col("_s") / F.col("_all")).otherwise(0.0)).drop("_s", "_one", "_all", f"_t_{d}")
    return out


def rake(
    cells: DataFrame, targets: dict[str, dict[str, float]] | None = None, *, sweeps: int = SWEEPS, temper: float = TEMPER, tolerance: float = TOLERANCE, state: dict | None = None,
) -> DataFrame:
    """``cells`` (source, lang, topic, tokens > 0) with weight, as shares of all, and residual: the largest gap between a marginal and its target.

    ``state``, if given, receives the sweeps done and the residual.
    """
    if cells.limit(BROADCAST_CELLS + 1).count() <= BROADCAST_CELLS:
        cells = cells.repartition(1)
    out = cut(_with_goals(cells, targets or {}, temper).withColumn("weight", F.col("tokens").cast("double")))
    done, gap = 0, None
    while done < sweeps and (gap is None or gap > tolerance):
        for d in DIMENSIONS:
            now = F.sum("weight").over(Window.partitionBy(d))
            out = out.withColumn("_now", now).withColumn("weight", F.when(F.col("_now") > 0, F.col("weight") * (F.col(f"goal_{d}") / F.col("_now"))).otherwise(0.0)).drop("_now")
        gaps = [F.abs(F.sum("weight").over(Window.partitionBy(d)) - F.col(f"goal_{d}")) for d in DIMENSIONS]
        out = cut(out.withColumn("_gap", F.greatest(*gaps)))
        gap, done = out.agg(F.max("_gap")).first()[0] or 0.0, done + 1
        out = out.drop("_gap")
    if state is not None:
        state.update(sweeps=done, residual=gap)
    return out.drop(*[f"goal_{d}" for d in DIMENSIONS]).withColumn("residual", F.lit(gap).cast("double"))


def calibrate(
    docs: DataFrame, targets: dict[str, dict[str, float]] | None = None, *, text_col: str = "text", topic_col: str | None = None, lexicon: dict[str, tuple[str, ...]] | None = None,
    sweeps: int = SWEEPS, temper: float = TEMPER, tolerance: float = TOLERANCE,
) -> DataFrame:
    """Cells with their sampling rate: source, lang, topic, tokens, weight, residual, rate (at most 1, 1 for the most wanted cell)."""
    tagged = _tagged(docs, text_col, topic_col, lexicon)
    cells = (
        tagged.groupBy(F.col("_source").alias("source"), F.col("_lang").alias("lang"), F.col("_topic").alias("topic"))
        .agg(F.sum("_tokens").alias("tokens")).where("tokens > 0")
    )
    raked = rake(cut(cells), targets, sweeps=sweeps, temper=temper, tolerance=tolerance)
    top = raked.agg(F.max(F.col("weight") / F.col("tokens")).alias("_top"))
    return raked.crossJoin(F.broadcast(top)).select(
        *DIMENSIONS, "tokens", "weight", "residual", F.when(F.col("_top") > 0, F.col("weight") / F.col("tokens") / F.col("_top")).otherwise(F.lit(1.0)).alias("rate")
    )


def draw(ident: Column, seed: str = SEED) -> Column:
    """A slot in 0..SLOTS-1 from the id alone."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(seed + ":"), F.coalesce(ident.cast("string"), F.lit("")))), 1, 10), 16, 10).cast("long")


def sample(
    spark: SparkSession, docs: DataFrame, targets: dict[str, dict[str, float]] | None = None, *,
    id_col: str = "doc_id", text_col: str = "text", topic_col: str | None = None, lexicon: dict[str, tuple[str, ...]] | None = None,
    sweeps: int = SWEEPS, temper: float = TEMPER, tolerance: float = TOLERANCE, seed: str = SEED,
) -> DataFrame:
    """``docs`` as ``_row`` with source, lang, topic, tokens, rate and kept."""
    rates = cut(calibrate(docs, targets, text_col=text_col, topic_col=topic_col, lexicon=lexicon, sweeps=sweeps, temper=temper, tolerance=tolerance)).select(
        F.col("source").alias("_source"), F.col("lang").alias("_lang"), F.col("topic").alias("_topic"), F.col("rate").alias("_rate")
    )
    if rates.limit(BROADCAST_CELLS + 1).count() <= BROADCAST_CELLS:
        rates = F.broadcast(rates)
    joined = _tagged(docs, text_col, topic_col, lexicon).join(rates, ["_source", "_lang", "_topic"], "left")
    rate = F.coalesce(F.col("_rate"), F.lit(1.0))
    kept = draw(F.col("_row")[id_col], seed) < F.round(rate * SLOTS).cast("long")
    return joined.select(
        "_row", F.col("_source").alias("source"), F.col("_lang").alias("lang"), F.col("_topic").alias("topic"),
        F.col("_tokens").alias("n_tokens"), rate.alias("rate"), (kept | (F.col("_tokens") == 0)).alias("kept"),
    )


def oracle_ctes(source: str, sweeps: int = SWEEPS, temper: float = TEMPER, seed: str = SEED, tolerance: float = TOLERANCE) -> str:
    """DuckDB CTEs ending in ``mixed`` (doc_id, source, lang, topic, n_tokens, rate, kept) over a relation; needs WITH RECURSIVE."""
    words = "len(list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> ''))"
    hits = [f"len(list_filter(hits, lambda h: h IN ({', '.join(repr(x) for x in stems)})))" for stems in LEXICON.values()]
    best = f"greatest({', '.join(hits)})"
    chosen = " ".join(f"WHEN {h} = {best} THEN '{name}'" for name, h in zip(LEXICON, hits))
    ctes = [f"mix_raw AS (SELECT doc_id, source, lang, text, regexp_extract_all(lower(coalesce(text, '')), '{_stems(LEXICON)}', 1) AS hits FROM ({source}))",
            f"""mix_in AS (SELECT doc_id, coalesce(source, 'unknown') AS source, coalesce(lang, 'unknown') AS lang,
      CASE WHEN len(hits) > 0 THEN CASE {chosen} END WHEN contains(coalesce(text, ''), ' | ') THEN 'table'
           WHEN length(coalesce(text, '')) < 800 THEN 'brief' ELSE 'prose' END AS topic, {words}::BIGINT AS n_tokens FROM mix_raw)""",
            "w AS (SELECT source, lang, topic, sum(n_tokens)::BIGINT AS tokens FROM mix_in GROUP BY ALL HAVING sum(n_tokens) > 0)"]
    for d in DIMENSIONS:
        ctes.append(f"t_{d} AS (SELECT {d}, s / sum(s) OVER () AS goal_{d} FROM (SELECT {d}, pow(sum(tokens)::DOUBLE, {temper}) AS s FROM w GROUP BY {d}))")
    step = "g"
    for d in DIMENSIONS:
        step = f"(SELECT * REPLACE (weight * (goal_{d} / sum(weight) OVER (PARTITION BY {d})) AS weight) FROM {step})" if step != "g" else f"(SELECT * REPLACE (weight * (goal_{d} / sum(weight) OVER (PARTITION BY {d})) AS weight) FROM g WHERE k < {sweeps} AND gap > {tolerance})"
    gap = "greatest(" + ", ".join(f"abs(sum(weight) OVER (PARTITION BY {d}) - goal_{d})" for d in DIMENSIONS) + ")"
    ctes.append(f"""g AS (SELECT w.*, goal_source, goal_lang, goal_topic, tokens::DOUBLE AS weight, 0 AS k, 1.0::DOUBLE AS gap FROM w JOIN t_source USING (source) JOIN t_lang USING (lang) JOIN t_topic USING (topic)
  UNION ALL SELECT source, lang, topic, tokens, goal_source, goal_lang, goal_topic, weight, k + 1, max(cell_gap) OVER () FROM (SELECT *, {gap} AS cell_gap FROM {step}))""")
    ctes.append("rates AS (SELECT source, lang, topic, weight / tokens / max(weight / tokens) OVER () AS rate FROM g WHERE k = (SELECT max(k) FROM g))")
    ctes.append(f"""mixed AS (SELECT doc_id, source, lang, topic, n_tokens, coalesce(rate, 1.0) AS rate,
      (('0x' || substr(md5('{seed}:' || coalesce(doc_id::VARCHAR, '')), 1, 10))::BIGINT < round(coalesce(rate, 1.0) * {SLOTS})::BIGINT OR n_tokens = 0) AS kept
      FROM mix_in LEFT JOIN rates USING (source, lang, topic))""")
    return ",\n".join(ctes)


def oracle_sql() -> str:
    return f"WITH RECURSIVE {oracle_ctes('SELECT * FROM documents')}\nSELECT doc_id, source, lang, topic, n_tokens, round(rate * 1000000)::BIGINT AS rate_ppm, kept FROM mixed"
