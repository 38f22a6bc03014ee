"""PII: bootstrapped contextual extraction.

Seed entities (e-mail, IP, card and phone numbers found by format and checked, and long mixed-character secrets)
induce lexical patterns: the two words before an entity, the punctuation that touches it on either side. Spark
joins patterns and instances into a weighted graph and scores it in rounds: a pattern is as good as the share of
its occurrences (any word between its affixes counts, ordinary ones too) that hold trusted instances, an instance that is no seed
is trusted as the noisy-or of its patterns. Patterns that stay confident then find identifiers that no format
rule knows.

A pattern needs MIN_SEEDS distinct seeds at every corpus size. Patterns stay in a table: their occurrences are counted
with BLOCK patterns broadcast at a time (one scan of the texts for each block), and spans meet them in a join.

The spans with their contexts are found in one scan and, like the graph tables, cut in the shared checkpoint folder. A
span that has the form of a secret is a trusted seed and comes out in any context.

Defined results: null and empty texts have no spans; texts are read whole; an identifier counts once per
place, longest base kind first never replaced by a found one; repeated rows give equal spans; an empty table
gives an empty result; other columns are never read. Offsets are code points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.llm.common import bound_batches, cut

KINDS = ("email", "ip", "card", "phone", "secret")
BASE = KINDS[:4]
MIN_SEEDS = 5
BLOCK = 100_000
ROUNDS = 3
CONFIDENT = 0.8

Span = tuple[int, int, str]

LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+){3,}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
SECRET = re.compile(r"[A-Za-z0-9+/_=-]{32,}")
#: What a found identifier must look like: one run of four characters or more with a digit or an at sign.
LIKE = re.compile(r"[A-Za-z0-9@._%+:/=-]{4,}")
MARK = re.compile(r"[0-9@]")
#: Punctuation beside an entity is compared as it stands up to this length, by its hash beyond.
AFFIX = 64
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def luhn(digits: str) -> bool:
    total = 0
    for k, ch in enumerate(reversed(digits)):
        d = ord(ch) - 48
        total += d if k % 2 == 0 else (2 * d if d < 5 else 2 * d - 9)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(text: str) -> Iterator[Span]:
    """Each @ can only be reached from the run of local characters before it, so every @ is looked at once."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            yield start, m.end(), "email"
            done = m.end()
        at = text.find("@", max(at + 1, done))


def addresses(text: str) -> Iterator[Span]:
    for m in DOTTED.finditer(text):
        parts, at = m[0].split("."), m.start()
        for k in range(0, len(parts) - 3, 4):
            four = parts[k : k + 4]
            end = at + sum(map(len, four)) + 3
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in four):
                yield at, end, "ip"
            at = end + 1


def base_spans(text: str) -> list[Span]:
    """Checked spans of the four base kinds, by start, then kind as listed."""
    out = list(emails(text)) if "@" in text else []
    out += addresses(text)
    out += [(m.start(), m.end(), "card") for m in CARD.finditer(text) if m.end() - m.start() >= 14 and 14 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
    if "+" in text:
        out += [(m.start(), m.end(), "phone") for m in PHONE.finditer(text) if 10 <= len(_digits(m[0])) <= 15]
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2])))


def candidates(text: str, taken: list[Span]) -> list[tuple[int, int, str | None]]:
    """Seeds (with their kind) and other identifier-like runs (None) in order of start."""
    out: list[tuple[int, int, str | None]] = list(taken)
    busy = sorted((s, e) for s, e, _ in taken)
    k = 0
    for m in LIKE.finditer(text):
        s, e = m.start(), m.end()
        while e > s and text[e - 1] in ".:=/-%+":
            e -= 1
        while k < len(busy) and busy[k][1] <= s:
            k += 1
        if e - s < 4 or (k < len(busy) and busy[k][0] < e) or not MARK.search(text, s, e):
            continue
        secret = e - s >= 32 and SECRET.fullmatch(text, s, e) and any(c.isalpha() for c in text[s:e])
        out.append((s, e, "secret" if secret else None))
    return sorted(out, key=lambda x: x[:2])


def contexts(text: str, spans: list) -> Iterator[tuple[str, str]]:
    """(pattern, span text) of each span: the two words before its word (empty before the text begins), the characters of its own words around it."""
    words = [(m.start(), m.end()) for m in WORD.finditer(text)]
    k = 0
    for s, e, _ in spans:
        while k < len(words) and words[k][1] <= s:
            k += 1
        last = k
        while words[last][1] < e:
            last += 1
        w2, w1 = (text[words[i][0] : words[i][1]] if i >= 0 else "" for i in (k - 2, k - 1))
        yield pattern_key(w2, w1, text[words[k][0] : s], text[e : words[last][1]]), text[s:e]


def affix(s: str) -> str:
    """Punctuation as a pattern holds it: as it stands, or its length and hash."""
    return s if len(s) <= AFFIX else f"{len(s)} {hashlib.md5(s.encode('utf-8', 'surrogatepass')).hexdigest()}"


def pattern_key(w2: str, w1: str, prefix: str, suffix: str) -> str:
    return "\t".join((w2, w1, affix(prefix), affix(suffix)))


def fits(word: str, prefix: str, suffix: str) -> bool:
    """Whether a word is something between the two affixes of a pattern."""
    n, m = (len(x) if len(x) <= AFFIX and " " not in x else int(x.split(" ")[0]) for x in (prefix, suffix))
    return len(word) > n + m and affix(word[:n]) == prefix and affix(word[len(word) - m :]) == suffix


def _scanned(docs: DataFrame) -> DataFrame:
    """uid, k, n_<base kind>, base_sha256, spans (array of s, e, kind (null: not a seed), pattern, instance): one row per row of ``docs`` (k, t)."""
    parts = ["s", "e", "kind", "pattern", "instance"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for key, text in zip(pdf["k"], pdf["t"]):
                text = text or ""
                base = base_spans(text)
                spans = candidates(text, base)
                count = Counter(k for _, _, k in base)
                seen = [(*span, *there) for span, there in zip(spans, contexts(text, spans)) if span[2] or there[0]]
                rows.append((key, *(count[k] for k in BASE), hashlib.sha256(written(base).encode()).hexdigest(), *([x[i] for x in seen] for i in range(len(parts)))))
            yield pd.DataFrame(rows, columns=["k", *(f"n_{k}" for k in BASE), "base_sha256", *parts])

    schema = f"k {docs.schema['k'].dataType.simpleString()}, " + ", ".join(f"n_{k} long" for k in BASE)
    schema += ", base_sha256 string, s array<int>, e array<int>, kind array<string>, pattern array<string>, instance array<string>"
    return cut(docs.mapInPandas(run, schema).withColumn("spans", F.arrays_zip(*parts)).drop(*parts).withColumn("uid", F.monotonically_increasing_id()))


def _occurrences(docs: DataFrame, patterns: list[str]) -> DataFrame:
    """pattern, total: how often a single word stands where the pattern says, between its affixes."""
    spark = docs.sparkSession
    table: dict[tuple[str, str], list[tuple[str, str, str]]] = {}
    for p in patterns:
        w2, w1, prefix, suffix = p.split("\t")
        table.setdefault((w2, w1), []).append((prefix, suffix, p))
    shared = spark.sparkContext.broadcast((table, {k[1] for k in table}))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        by_words, last_words = shared.value
        for pdf in batches:
            total: Counter = Counter()
            for text in pdf["t"]:
                words = ["", "", *WORD.findall(text or "")]
                for k in range(2, len(words)):
                    if words[k - 1] in last_words and (here := by_words.get((words[k - 2], words[k - 1]))):
                        for prefix, suffix, p in here:
                            if fits(words[k], prefix, suffix):
                                total[p] += 1
            yield pd.DataFrame(list(total.items()), columns=["pattern", "total"])

    return docs.mapInPandas(run, "pattern string, total long").groupBy("pattern").agg(F.sum("total").alias("total"))


def _totals(docs: DataFrame, patterns: DataFrame) -> DataFrame:
    """pattern, total of every pattern, with at most about BLOCK patterns at once in the driver and the workers."""
    n = -(-patterns.count() // BLOCK)
    block = F.pmod(F.xxhash64("pattern"), F.lit(max(n, 1)))
    out = docs.sparkSession.createDataFrame([], "pattern string, total long")
    for k in range(n):
        out = out.unionByName(cut(_occurrences(docs, [r[0] for r in patterns.where(block == k).collect()])))
    return out


def confident_patterns(docs: DataFrame, spans: DataFrame, *, min_seeds: int = MIN_SEEDS, rounds: int = ROUNDS, confident: float = CONFIDENT) -> DataFrame:
    """pattern, kind, good (confidence) from ``confident`` on; ``docs`` has a column t, ``spans`` one row per span."""
    edges = cut(spans.where("pattern <> ''").groupBy("pattern", "instance", "kind").agg(F.count("*").alias("n")))
    seeds = edges.where("kind IS NOT NULL")
    living = cut(seeds.groupBy("pattern", "kind").agg(F.countDistinct("instance").alias("seeds")).where(F.col("seeds") >= min_seeds))
    # entities of several words are no single filler: a pattern occurs at least as often as spans were seen in it
    seen = edges.groupBy("pattern").agg(F.sum("n").alias("seen"))
    counted = living.join(_totals(docs, living.select("pattern").distinct()), "pattern", "left").join(seen, "pattern")
    living = cut(counted.withColumn("total", F.greatest(F.coalesce("total", F.lit(0)), "seen")).drop("seen"))
    graph = cut(
        living.select("pattern", F.col("kind").alias("as_kind"), "total").join(edges, "pattern")
        .select("pattern", "as_kind", "total", "instance", "n", (F.col("kind") == F.col("as_kind")).alias("same"), F.col("kind").isNull().alias("open"))
        .groupBy("pattern", "as_kind", "total", "instance").agg(F.sum("n").alias("n"), F.max(F.coalesce("same", F.lit(False))).alias("seed"), F.min("open").alias("open"))
    )
    trust = graph.select("as_kind", "instance", F.col("seed").cast("double").alias("trust")).groupBy("as_kind", "instance").agg(F.max("trust").alias("trust"))
    good = graph.select("pattern", "as_kind", F.lit(0.0).alias("good"), "total")
    for _ in range(rounds):
        good = graph.join(trust, ["as_kind", "instance"]).groupBy("pattern", "as_kind").agg(
            (F.sum(F.col("n") * F.col("trust")) / (F.max("total") + 1)).alias("good"), F.max("total").alias("total")
        )
        good = cut(good.withColumn("good", F.least("good", F.lit(1.0))))
        doubt = graph.join(good.select("pattern", "as_kind", "good"), ["pattern", "as_kind"]).groupBy("as_kind", "instance").agg(
            F.max("seed").alias("seed"), F.max("open").alias("open"), F.sum(F.ln(F.greatest(1 - F.col("good"), F.lit(1e-9)))).alias("ln")
        )
        trust = cut(doubt.select("as_kind", "instance", F.when(F.col("seed"), 1.0).when(F.col("open"), 1 - F.exp("ln")).otherwise(0.0).alias("trust")))
    return good.where(F.col("good") >= confident).select("pattern", F.col("as_kind").alias("kind"), "good")


def written(spans: list[Span]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, e, k in sorted(spans, key=lambda x: (x[0], KINDS.index(x[2]), x[1])))


def extract(spark: SparkSession, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """Per document: counts of base kinds, base_sha256, spans (base and found, secrets by form among them), n_found, n_spans (all)."""
    bound_batches(spark)
    narrow = docs.select(F.col(id_col).alias("k"), F.col(text_col).alias("t"))
    scanned = _scanned(narrow)
    each = scanned.select("uid", F.explode("spans").alias("x")).select("uid", "x.*")
    best = confident_patterns(narrow.select("t"), each, **options).groupBy("pattern").agg(F.max(F.struct("good", "kind"))["kind"].alias("as_kind"))
    place = lambda s, kind, e: F.struct(s.alias("s"), F.array_position(F.array(*map(F.lit, KINDS)), kind).alias("kind"), e.alias("e"))
    open_ = each.where(F.col("kind").isNull() | (F.col("kind") == "secret")).join(best, "pattern", "left").withColumn("as_kind", F.coalesce("as_kind", "kind"))
    found = open_.where("as_kind IS NOT NULL").groupBy("uid").agg(F.collect_list(place(F.col("s"), F.col("as_kind"), F.col("e"))).alias("found"))
    base = F.transform(F.filter("spans", lambda x: x["kind"].isin(*BASE)), lambda x: place(x["s"], x["kind"], x["e"]))
    every = F.array_sort(F.when(F.col("found").isNull(), base).otherwise(F.concat(base, "found")))
    text = F.array_join(F.transform(every, lambda x: F.concat_ws(":", F.element_at(F.array(*map(F.lit, KINDS)), x["kind"].cast("int")), x["s"].cast("string"), x["e"].cast("string"))), ",")
    return scanned.join(found, "uid", "left").select(
        F.col("k").alias(id_col), *(f"n_{k}" for k in BASE), "base_sha256", text.alias("spans"), F.when(F.col("found").isNull(), 0).otherwise(F.size("found")).cast("long").alias("n_found"), F.size(every).cast("long").alias("n_spans")
    )


def redact(text: str, spans: list[Span]) -> str:
    """The text with every span replaced by its kind in brackets; overlapping spans are merged into the first."""
    out, at = [], 0
    for s, e, k in sorted(spans):
        if s >= at:
            out += [text[at:s], f"[{k.upper()}]"]
        at = max(at, e)
    return "".join(out) + text[at:]
