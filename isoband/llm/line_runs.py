"""Line dedup: repeated runs of lines found with a suffix array over line-ID sequences, later copies deleted.

A document is its sequence of non-blank lines (trimmed). A run counts as repeated when it holds MIN_WORDS words or
more (``min_words``; with 1 a run of any length counts) and occurs earlier in the corpus, in order of (doc_id, line). Every line of a later copy goes; the first copy stays.

Stages, each a table:

1. Lines that occur once cannot be part of a repeated run, so they cut documents into segments of lines that
   occur again; segments with too few words go. Equal segments collapse to the earliest, the others are later copies as a whole.
2. Distributed prefix doubling ranks the suffixes of what is left: rank pairs (rank of the first 2^m lines, rank
   of the next 2^m) are deduplicated, range-sorted, and numbered in order; the numbers are the ranks by 2^(m+1) lines.
   The shortest runs that count hold at most MIN_WORDS lines, so log2(MIN_WORDS) rounds are enough.
3. Suffixes that share their first L lines form an LCP interval of the suffix array. It is named by the ranks of its first and
   last 2^m of L lines. For each suffix the shortest L that reaches MIN_WORDS is looked up, from its first line on and
   also backwards from its last; all members of an interval but the earliest are later copies. A maximal repeated run is
   the union of these intervals' runs: wherever a start no longer reaches MIN_WORDS before the run ends, the
   backward run from its end covers it.

Departure from a full suffix array: doubling ends at the depth that tells the shortest qualifying runs apart, and
intervals are met by their depth rather than by scanning neighbours in rank order; what follows a qualifying start is
covered by the next starts. ``maximal_runs`` gives the maximal runs as rows, ``suffix_array`` the order itself.

Nothing is gathered but per document; hot lines, hot rank pairs and hot groups of copies are pre-aggregated, and the
joins that bring the result back to their rows deal them to several tasks.

Defined results: null and empty texts stay as they are; blank lines are never removed; very long texts are one
sequence like any other; rows with equal doc_id and text are one document; a null doc_id sorts first; an empty
table gives an empty result; extra columns pass through ``dedup`` untouched.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from isoband.llm.common import SPACE, cut, spread_join

MIN_WORDS = 50
BROADCAST_DOCS = 200_000
BROADCAST_LINES = 2_000_000
BLANKS = " \t\n\x0b\x0c\r"


def _text_hash(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


def _lines(docs: DataFrame) -> DataFrame:
    """d, h, at (index among non-blank lines), pos (index among all lines), x, y (line id), words; ``docs`` has d, t."""
    each = docs.where(F.col("t").isNotNull()).select("d", _text_hash(F.col("t")).alias("h"), F.split("t", "\n").alias("all"))
    trimmed = each.select("d", "h", F.transform("all", lambda x, i: F.struct(F.trim(x, F.lit(BLANKS)).alias("s"), i.alias("pos"))).alias("all"))
    full = trimmed.select("d", "h", F.posexplode(F.filter("all", lambda x: x["s"] != "")).alias("at", "line"))
    return full.select(
        "d", "h", "at", F.col("line.pos").alias("pos"), F.xxhash64("line.s").alias("x"), F.xxhash64(F.lit(7), "line.s").alias("y"),
        F.size(F.split("line.s", SPACE)).alias("words"),
    )


def segments(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """d, h, first (at), lines (array of at, pos, x, y, words): maximal stretches of lines that occur again somewhere."""
    lines = _lines(docs)
    again = cut(lines.groupBy("x").agg(F.count("*").alias("n")).where("n > 1"))
    kept = spread_join(lines, again, ["x"]).drop("n").dropDuplicates(["d", "h", "at"])
    order = Window.partitionBy("d", "h").orderBy("at")
    stretch = kept.withColumn("stretch", F.col("at") - F.row_number().over(order))
    out = stretch.groupBy("d", "h", "stretch").agg(
        F.min("at").alias("first"), F.sum("words").alias("total"), F.sort_array(F.collect_list(F.struct("at", "pos", "x", "y", "words"))).alias("lines")
    )
    return out.where(F.col("total") >= min_words).select("d", "h", "first", "lines")


def _windows(words: np.ndarray, min_words: int) -> list[list[int]]:
    """For each start, the lengths of the shortest runs with ``min_words`` words, met forwards and backwards."""
    n = len(words)
    total = np.r_[0, np.cumsum(words)]
    out: list[set[int]] = [set() for _ in range(n)]
    ends = np.searchsorted(total, total[:-1] + min_words)
    for s in range(n):
        if ends[s] <= n:
            out[s].add(int(ends[s]) - s)
    starts = np.searchsorted(total, total[1:] - min_words, side="right") - 1
    for e in range(n):
        if starts[e] >= 0 and total[e + 1] - total[starts[e]] >= min_words:
            out[int(starts[e])].add(e + 1 - int(starts[e]))
    return [sorted(x) for x in out]


def _positions(reps: DataFrame, min_words: int) -> DataFrame:
    """seg, i, x, y, runs: one row per line of a representative segment."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for seg, lines in zip(pdf["seg"], pdf["lines"]):
                runs = _windows(np.array([x["words"] for x in lines]), min_words)
                rows += [(seg, i, x["x"], x["y"], r) for i, (x, r) in enumerate(zip(lines, runs))]
            yield pd.DataFrame(rows, columns=["seg", "i", "x", "y", "runs"])

    return reps.select("seg", "lines").mapInPandas(run, "seg long, i int, x long, y long, runs array<int>")


def ranked(pairs: DataFrame, a: str, b: str) -> DataFrame:
    """Distinct pairs with their number of rows n and an order-preserving rank: range-sorted, numbered by partition and row."""
    counted = pairs.groupBy(a, b).agg(F.count("*").alias("n"))
    return cut(counted.repartitionByRange(a, b).sortWithinPartitions(a, b).withColumn("rank", F.monotonically_increasing_id()))


def suffix_ranks(positions: DataFrame, levels: int) -> DataFrame:
    """``positions`` (seg, i, x, y) with r0 .. r<levels>: the rank of each suffix by its first 2^m lines."""
    out = cut(spread_join(positions, ranked(positions, "x", "y"), ["x", "y"]).withColumnRenamed("rank", "r0").drop("x", "y", "n"))
    order = Window.partitionBy("seg").orderBy("i")
    for m in range(levels):
        paired = out.withColumn("_next", F.coalesce(F.lead(f"r{m}", 1 << m).over(order), F.lit(-1)))
        out = cut(spread_join(paired, ranked(paired, f"r{m}", "_next"), [f"r{m}", "_next"]).withColumnRenamed("rank", f"r{m + 1}").drop("_next", "n"))
    return out


def suffix_array(positions: DataFrame, levels: int) -> DataFrame:
    """The suffixes in lexicographic order of their first 2^levels lines: seg, i, rank."""
    return suffix_ranks(positions, levels).select("seg", "i", F.col(f"r{levels}").alias("rank")).orderBy("rank", "seg", "i")


def later_copies(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """d, h, gone (array of line indexes to delete); ``docs`` has d, t."""
    seg = segments(docs, min_words)
    ids = F.struct(F.transform("lines", lambda x: x["x"]), F.transform("lines", lambda x: x["y"]))
    seg = cut(seg.select("d", "h", "first", "lines", F.xxhash64(ids).alias("k1"), F.xxhash64(F.lit(3), ids).alias("k2")))
    place = F.struct("d", "h", "first")
    earliest = cut(seg.groupBy("k1", "k2").agg(F.min(place).alias("head"), F.count("*").alias("n")))
    marked = spread_join(seg, earliest, ["k1", "k2"]).select("d", "h", "first", "lines", place.eqNullSafe(F.col("head")).alias("rep"))
    copies = marked.where(~F.col("rep")).select("d", "h", F.explode(F.transform("lines", lambda x: x["pos"])).alias("pos"))
    reps = cut(marked.where("rep").select(F.xxhash64("d", "h", "first").alias("seg"), "d", "h", "first", "lines"))

    spots = cut(_positions(reps, min_words))
    longest = spots.agg(F.max(F.array_max("runs"))).first()[0] or 1
    levels = int(longest).bit_length() - 1
    ranks = suffix_ranks(spots, levels)
    per = ranks.groupBy("seg").agg(F.sort_array(F.collect_list(F.struct("i", F.array(*[f"r{m}" for m in range(levels + 1)]).alias("r"), "runs"))).alias("s"))

    def interval(length: Column, at: Column) -> Column:
        m = F.floor(F.log2(length.cast("double")) + 1e-9).cast("int")
        rank = lambda i: F.get(F.get("s", i)["r"], m)
        return F.struct(at.alias("i"), length.alias("len"), rank(at).alias("ra"), rank((at + length - F.pow(F.lit(2), m)).cast("int")).alias("rb"))

    runs = per.select("seg", F.explode(F.flatten(F.transform("s", lambda x: F.transform(x["runs"], lambda n: interval(n, x["i"]))))).alias("w")).select("seg", "w.*")
    held = cut(runs.join(reps.select("seg", "d", "h", "first"), "seg").withColumn("place", F.struct("d", "h", (F.col("first") + F.col("i")).alias("line"))))
    heads = cut(held.groupBy("len", "ra", "rb").agg(F.min("place").alias("head"), F.count("*").alias("n")).where("n > 1"))
    later = spread_join(held, heads, ["len", "ra", "rb"]).where("place > head").select("seg", F.explode(F.sequence(F.col("i"), F.col("i") + F.col("len") - 1)).alias("i")).distinct()
    per_seg = later.groupBy("seg").agg(F.collect_list("i").alias("is"))
    inner = per_seg.join(reps, "seg").select("d", "h", F.explode(F.transform("is", lambda i: F.get("lines", i)["pos"])).alias("pos"))
    return copies.unionByName(inner).groupBy("d", "h").agg(F.collect_set("pos").alias("gone"))


def maximal_runs(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """One row for each maximal run of lines that repeats an earlier one: id, first_line, last_line (indexes among all
    lines, blank ones inside a run included), n_lines (not blank), n_words; rows of equal id and text are one document."""
    source = docs.select(F.col(id_col).alias("d"), F.col(text_col).alias("t")).distinct()
    gone = later_copies(source, min_words).select("d", "h", F.explode("gone").alias("pos"))
    lines = _lines(source).join(gone.withColumnRenamed("d", "_d").withColumnRenamed("h", "_h").withColumnRenamed("pos", "_pos"), F.col("d").eqNullSafe(F.col("_d")) & (F.col("h") == F.col("_h")) & (F.col("pos") == F.col("_pos")))
    order = Window.partitionBy("d", "h").orderBy("at")
    runs = lines.withColumn("run", F.col("at") - F.row_number().over(order)).groupBy("d", "h", "run").agg(
        F.min("pos").alias("first_line"), F.max("pos").alias("last_line"), F.count("*").alias("n_lines"), F.sum("words").cast("long").alias("n_words")
    )
    return runs.select(F.col("d").alias(id_col), "first_line", "last_line", "n_lines", "n_words")


def dedup(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """``docs`` as struct ``_row`` with the cleaned text, n_lines and n_removed."""
    gone = cut(later_copies(docs.select(F.col(id_col).alias("d"), F.col(text_col).alias("t")), min_words))
    n, lines = gone.agg(F.count("*"), F.sum(F.size("gone"))).first()
    if n <= BROADCAST_DOCS and (lines or 0) <= BROADCAST_LINES:
        gone = F.broadcast(gone)
    boxed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col(id_col).alias("_d"), F.col(text_col).alias("_t"))
    joined = boxed.join(gone, boxed["_d"].eqNullSafe(gone["d"]) & (_text_hash(boxed["_t"]) == gone["h"]), "left").select("_row", "_t", "gone")
    split = joined.withColumn("_lines", F.split("_t", "\n"))
    left = F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), "gone")
    clean = F.when(F.col("gone").isNull(), F.col("_t")).otherwise(F.array_join(F.transform(left, lambda i: F.get("_lines", i)), "\n"))
    return split.select(
        "_row", clean.alias("text"), F.coalesce(F.when(F.col("_t").isNotNull(), F.size("_lines")), F.lit(0)).cast("long").alias("n_lines"),
        F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_removed"),
    )


def oracle_ctes(source: str, prefix: str = "lr", min_words: int = MIN_WORDS) -> str:
    """DuckDB CTEs ending in <prefix>_out (doc_id, text, n_lines, n_removed): every shortest qualifying window by content."""
    p = prefix
    blanks = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"
    return f"""
{p}_in AS (SELECT doc_id, text FROM ({source})),
{p}_raw AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS s, generate_subscripts(string_split(text, chr(10)), 1) AS pos FROM {p}_in WHERE text IS NOT NULL),
{p}_l AS (SELECT doc_id, pos, trim(s, {blanks}) AS s, row_number() OVER (PARTITION BY doc_id ORDER BY pos) AS nr FROM {p}_raw WHERE trim(s, {blanks}) <> ''),
{p}_c AS (SELECT *, sum(len(regexp_split_to_array(s, '[\\x20\\x09-\\x0D]+'))) OVER (PARTITION BY doc_id ORDER BY nr)::BIGINT AS cum, len(regexp_split_to_array(s, '[\\x20\\x09-\\x0D]+')) AS words FROM {p}_l),
{p}_a AS (SELECT doc_id, list(s ORDER BY nr) AS ss FROM {p}_l GROUP BY doc_id),
{p}_f AS (SELECT a.doc_id, a.nr AS i, b.nr AS e FROM {p}_c a ASOF JOIN {p}_c b ON a.doc_id = b.doc_id AND a.cum - a.words + {min_words} <= b.cum),
{p}_b AS (SELECT a.doc_id, b.nr AS i, a.nr AS e FROM {p}_c a ASOF JOIN {p}_c b ON a.doc_id = b.doc_id AND a.cum - {min_words} >= b.cum - b.words),
{p}_w AS (SELECT doc_id, i, e, array_to_string(ss[i:e], chr(10)) AS k FROM (SELECT * FROM {p}_f UNION SELECT * FROM {p}_b) JOIN {p}_a USING (doc_id)),
{p}_d AS (SELECT doc_id, i, e FROM {p}_w QUALIFY row_number() OVER (PARTITION BY k ORDER BY doc_id, i) > 1),
{p}_g AS (SELECT DISTINCT d.doc_id, pos FROM {p}_d d JOIN {p}_l l ON d.doc_id = l.doc_id AND l.nr BETWEEN d.i AND d.e),
{p}_t AS (SELECT r.doc_id, string_agg(r.s, chr(10) ORDER BY r.pos) FILTER (g.pos IS NULL) AS text, count(*)::BIGINT AS n_lines, count(g.pos)::BIGINT AS n_removed
  FROM {p}_raw r LEFT JOIN {p}_g g ON r.doc_id = g.doc_id AND r.pos = g.pos GROUP BY r.doc_id),
{p}_out AS (SELECT i.doc_id, CASE WHEN i.text IS NULL THEN NULL ELSE coalesce(t.text, '') END AS text, coalesce(n_lines, 0) AS n_lines, coalesce(n_removed, 0) AS n_removed
  FROM {p}_in i LEFT JOIN {p}_t t ON i.doc_id = t.doc_id)"""


def oracle_sql(min_words: int = MIN_WORDS) -> str:
    return f"WITH {oracle_ctes('SELECT doc_id, text FROM documents', min_words=min_words)}\nSELECT doc_id, text, n_lines, n_removed FROM lr_out"
