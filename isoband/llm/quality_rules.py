"""Quality rules: a table of thresholds compiled into one projection of built-in expressions.

Each rule bounds a numerator against a denominator in integer arithmetic, so any engine decides alike.

Defined results: a null or empty text has no words and fails; very long texts are evaluated whole in one row;
repeated rows are judged alike; an empty table gives an empty result; other columns of the input are left out
(``assess``) or carried through unread (``keep_good``).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from isoband.llm.common import words_of

# Frequent function words of the four languages, lower case.
STOP_WORDS = (
    "the", "of", "and", "to", "in", "is", "that", "for", "on", "with", "be", "this", "it", "as", "was",
    "der", "die", "das", "und", "ist", "zu", "den", "von", "mit", "ein", "eine", "nicht", "für", "dem", "im",
    "le", "la", "les", "de", "des", "et", "est", "un", "une", "que", "en", "pour", "dans", "du", "qui",
    "el", "los", "las", "y", "del", "por", "se", "con", "para", "no", "al", "lo", "su", "una", "es",
)
SYMBOLS = "#*$%&|<>"
WINDOW = 8


@dataclass(frozen=True)
class Rule:
    """Keep while ``lo * den <= 100 * num <= hi * den``; a bound of None is open. ``den`` None stands for 100."""

    name: str
    num: str
    den: str | None = None
    lo: int | None = None
    hi: int | None = None

    def passes(self) -> Column:
        num = F.col(self.num) * 100
        den = F.col(self.den) if self.den else F.lit(100).cast("long")
        ok = F.lit(True)
        if self.lo is not None:
            ok = ok & (num >= den * self.lo)
        if self.hi is not None:
            ok = ok & (num <= den * self.hi)
        return ok

    def sql(self) -> str:
        den = self.den or "100"
        bounds = [f"100 * {self.num} >= {self.lo} * {den}"] if self.lo is not None else []
        bounds += [f"100 * {self.num} <= {self.hi} * {den}"] if self.hi is not None else []
        return " AND ".join(bounds) or "TRUE"


#: The base rules of the contract come first; the rest is this method's verdict.
BASE_RULES = (
    Rule("enough_words", "n_words", None, lo=20),
    Rule("few_repeated_windows", "n_repeat_words", "n_words", hi=30),
)
RULES = (
    Rule("word_length", "word_chars", "n_words", lo=200, hi=1500),
    Rule("few_symbols", "n_symbols", "n_words", hi=10),
    Rule("stop_words", "n_stop_words", None, lo=1),
    Rule("few_repeated_lines", "n_dup_lines", "n_lines", hi=50),
    Rule("few_bullet_lines", "n_bullet_lines", "n_lines", hi=90),
    Rule("few_cut_lines", "n_ellipsis_lines", "n_lines", hi=30),
)


def _stop_forms() -> list[str]:
    return [f for w in STOP_WORDS for f in dict.fromkeys((w, w.capitalize(), w.upper()))]


def measures(df: DataFrame, text_col: str = "text") -> DataFrame:
    """``df`` with every count that the rules name.

    Three stacked projections and no exchange: texts to words and lines, words to hashes of 8-word windows,
    hashes to counts. Repeats are looked for (by a sort inside the row) only if a text has two equal hashes.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    df = df.withColumn("_words", words_of(F.col(text_col))).withColumn(
        "_lines", F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    )
    df = df.withColumn("_windows", F.transform("_words", lambda w: F.xxhash64(w)))
    step = 1
    while step < WINDOW:  # hashes of 1, 2, 4, 8 words: each level pairs two of the level below
        df = df.withColumn("_windows", _paired("_windows", step))
        step *= 2
    df = df.withColumn("_windows", F.slice("_windows", 1, F.greatest(F.size("_windows") - (WINDOW - 1), F.lit(0))))
    stop = _stop_forms()
    own = [c for c in df.columns if c not in ("_words", "_lines", "_windows")]
    counts = [
        F.size("_words").cast("long").alias("n_words"),
        F.length(F.array_join("_words", "")).cast("long").alias("word_chars"),
        (F.size(F.split(text, f"[{SYMBOLS}]")) - 1).cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.when(F.size("_windows") == F.size(F.array_distinct("_windows")), F.lit(0).cast("long")).otherwise(_covered("_windows")).alias("n_repeat_words"),
        F.size(F.filter("_words", lambda w: w.isin(stop))).cast("long").alias("n_stop_words"),
        F.size("_lines").cast("long").alias("n_lines"),
        F.size(F.filter("_lines", lambda x: x.rlike(r"^[\x20\x09-\x0D]*[-*•]"))).cast("long").alias("n_bullet_lines"),
        F.size(F.filter("_lines", lambda x: x.rlike(r"(\.\.\.|…)[\x20\x09-\x0D]*$"))).cast("long").alias("n_ellipsis_lines"),
    ]
    # A filter on a count is pushed down by writing its expression out, nested projections and all, many times
    # over. A row number beside the counts must not move, so they are computed once, here.
    df = df.select(*own, F.struct(*counts, F.monotonically_increasing_id().alias("_at")).alias("_counts"))
    return df.select(*own, "_counts.*").drop("_at")


def _paired(hashes: str, step: int) -> Column:
    return F.transform(hashes, lambda h, i: F.xxhash64(h, F.get(hashes, i + step)))


def _bound(value: Column, body) -> Column:
    """``body(value)`` with ``value`` evaluated once per row, however often the body names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _covered(windows: str) -> Column:
    """Words inside windows whose hash occurs twice or more: windows sorted by (hash, position), equal
    neighbours kept, then the union of their spans measured position by position."""
    tagged = F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i")))

    def repeated(s: Column) -> Column:
        same = lambda a, b: F.get(s, a)["h"] == F.get(s, b)["h"]
        hit = F.transform(
            s,
            lambda x, k: F.when(F.coalesce(same(k, k - 1), F.lit(False)) | F.coalesce(same(k, k + 1), F.lit(False)), x["i"]),
        )
        return F.sort_array(F.filter(hit, lambda p: p.isNotNull()))

    def spread(p: Column) -> Column:
        steps = F.transform(p, lambda at, k: F.least(F.lit(WINDOW), F.coalesce(F.get(p, k + 1) - at, F.lit(WINDOW))))
        return F.aggregate(steps, F.lit(0).cast("long"), lambda acc, x: acc + x)

    return _bound(_bound(F.sort_array(tagged), repeated), spread)


def verdict(rules: tuple[Rule, ...] = RULES) -> tuple[Column, Column]:
    """(base_failed, kept) over the columns of :func:`measures`."""
    base_ok, ok = F.lit(True), F.lit(True)
    for r in BASE_RULES:
        base_ok = base_ok & r.passes()
    for r in rules:
        ok = ok & r.passes()
    return ~base_ok, base_ok & ok


def assess(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """One row per document: id, counts, base_failed, kept, and the names of the rules it fails."""
    m = measures(df.select(F.col(id_col), F.col(text_col)), text_col)
    failed, kept = verdict(rules)
    names = F.filter(F.array(*[F.when(~r.passes(), F.lit(r.name)) for r in (*BASE_RULES, *rules)]), lambda x: x.isNotNull())
    return m.select(
        id_col, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        failed.alias("base_failed"), kept.alias("kept"), names.alias("failed_rules"),
    )


def keep_good(df: DataFrame, text_col: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows of ``df`` that pass every rule, with the columns they came with."""
    columns = df.columns
    boxed = df.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("_row"), F.col(text_col).alias("_text"))
    m = measures(boxed, "_text")
    return m.where(verdict(rules)[1]).select(*[F.col("_row")[c].alias(c) for c in columns])


def _stop_sql() -> str:
    return ", ".join(f"'{w}'" for w in _stop_forms())


def oracle_measures_sql(source: str, text: str = "text", extra: str = "doc_id") -> str:
    """DuckDB SELECT with the columns of :func:`measures` for a relation with unique doc_id."""
    return f"""
WITH src AS (SELECT * FROM ({source})),
w AS (SELECT doc_id, coalesce({text}, '') AS t,
        list_filter(regexp_split_to_array(coalesce({text}, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS words,
        list_filter(string_split(coalesce({text}, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS lines
      FROM src),
win AS (SELECT doc_id, i, array_to_string(words[i:i + {WINDOW - 1}], ' ') AS s
        FROM (SELECT doc_id, words, unnest(range(1, len(words) - {WINDOW - 2})) AS i FROM w WHERE len(words) >= {WINDOW})),
rep AS (SELECT doc_id, i FROM win QUALIFY count(*) OVER (PARTITION BY doc_id, s) > 1),
cov AS (SELECT doc_id, sum(least({WINDOW}, coalesce(nxt - i, {WINDOW}))) AS c
        FROM (SELECT doc_id, i, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS nxt FROM rep) GROUP BY doc_id)
SELECT w.doc_id, len(words)::BIGINT AS n_words,
  length(regexp_replace(t, '[\\x20\\x09-\\x0D]+', '', 'g'))::BIGINT AS word_chars,
  (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
  (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
  coalesce(c, 0)::BIGINT AS n_repeat_words,
  len(list_filter(words, lambda x: x IN ({_stop_sql()})))::BIGINT AS n_stop_words,
  len(lines)::BIGINT AS n_lines,
  len(list_filter(lines, lambda x: regexp_matches(x, '^[\\x20\\x09-\\x0D]*[-*•]')))::BIGINT AS n_bullet_lines,
  len(list_filter(lines, lambda x: regexp_matches(x, '(\\.\\.\\.|…)[\\x20\\x09-\\x0D]*$')))::BIGINT AS n_ellipsis_lines
FROM w LEFT JOIN cov USING (doc_id)"""


def base_ok_sql() -> str:
    return " AND ".join(f"({r.sql()})" for r in BASE_RULES)


def ok_sql() -> str:
    return " AND ".join(f"({r.sql()})" for r in (*BASE_RULES, *RULES))


def oracle_sql() -> str:
    return f"""
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  NOT ({base_ok_sql()}) AS base_failed, ({ok_sql()}) AS kept
FROM ({oracle_measures_sql('SELECT * FROM documents')})"""
