"""Quality classifier: a factorisation machine over hashed words, structure statistics and text metadata.

score = sigmoid(b + sum w_i x_i + sum_{i<j} <v_i, v_j> x_i x_j). The pairwise part is computed in time linear in
the non-zero features: half of the sum over factors of (sum_i v_if x_i)^2 - sum_i v_if^2 x_i^2.

Features of a text: word counts hashed into WORD_BUCKETS, square-rooted and scaled to unit length; a dozen statistics of its
structure and length, each as a value in [0, 1] and as an indicator of the tenth of the training sample it falls in.

Fitting: the FIT_ROWS labelled rows with the smallest hash of their id (a bounded sample; the bound is a
parameter) are featurised on the executors and fitted on the driver by Adam on the logistic loss. Every
document is scored, whole.

Defined results: null and empty texts have zero word features and get a score like any text; labels other than
0 and 1 and null labels are not used; with no usable label every score is 0.5, with one class its prior;
repeated rows score alike; an empty table gives an empty result; other columns are never read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.llm.common import bound_batches
from isoband.llm.words import WordHashes, split_lower, windows

WORD_BUCKETS = 1024
N_BINS = 10
RANK = 8
FIT_ROWS = 4000
STEPS = 150
STATS = (
    "log_words", "log_chars", "word_length", "symbols", "capitals", "digits", "stops", "distinct_words",
    "repeated_pairs", "repeated_windows", "repeated_lines", "words_per_line", "neighbour_repeats", "bars", "shouts",
)


def statistics(text: str | None, words: list[bytes], h: np.ndarray) -> list[float]:
    """Structure of a text, each value in [0, 1]."""
    text = text or ""
    n, chars = max(len(words), 1), max(len(text), 1)
    lines = [x for x in text.split("\n") if x.strip()]
    share = lambda a: 1.0 - len(np.unique(a)) / len(a) if len(a) else 0.0
    count = text.count
    raw = text.encode("utf-8", "surrogatepass")
    byte = np.bincount(np.frombuffer(raw, np.uint8), minlength=256) if raw else np.zeros(256, int)
    letters = max(int(byte[65:91].sum() + byte[97:123].sum()), 1)
    squash = lambda x, scale: x / (x + scale)
    return [
        min(np.log1p(len(words)) / 12, 1.0), min(np.log1p(len(text)) / 14, 1.0), squash(chars / n, 6.0),
        squash(sum(int(byte[ord(c)]) for c in "#*$%&|<>") / n, 0.2), int(byte[65:91].sum()) / letters, int(byte[48:58].sum()) / chars,
        (count(".") + count(",")) / (count(".") + count(",") + n), 1.0 - share(h), share(windows(h, 2)) if len(h) > 1 else 0.0,
        share(windows(h, 8)) if len(h) >= 8 else 0.0, 1.0 - len(set(lines)) / len(lines) if lines else 0.0,
        squash(n / max(len(lines), 1), 30.0), float(np.mean(h[1:] == h[:-1])) if len(h) > 1 else 0.0, squash(count(" | ") / n, 0.2), squash(count("!!") / n, 0.2),
    ]


def featurise(texts: list[str | None], hashes: WordHashes) -> tuple[np.ndarray, np.ndarray]:
    """(word features, statistics) of a batch."""
    bags, stats = np.zeros((len(texts), WORD_BUCKETS), np.float32), np.zeros((len(texts), len(STATS)), np.float32)
    for k, text in enumerate(texts):
        words = split_lower(text)
        h = hashes.of(words)
        stats[k] = statistics(text, words, h)
        if len(h):
            bag = np.sqrt(np.bincount((h & np.uint64(WORD_BUCKETS - 1)).astype(np.int64), minlength=WORD_BUCKETS))
            bags[k] = bag / np.linalg.norm(bag)
    return bags, stats


@dataclass
class Machine:
    """A fitted factorisation machine (a few hundred kB whatever the corpus)."""

    edges: np.ndarray
    bias: float
    w: np.ndarray
    v: np.ndarray

    def design(self, bags: np.ndarray, stats: np.ndarray) -> np.ndarray:
        bins = np.zeros((len(stats), len(STATS) * N_BINS), np.float32)
        for k in range(len(STATS)):
            at = np.searchsorted(self.edges[k], stats[:, k], side="right")
            bins[np.arange(len(stats)), k * N_BINS + at] = 1.0
        return np.hstack([bags, stats, bins])

    def margin(self, x: np.ndarray) -> np.ndarray:
        s = x @ self.v
        return self.bias + x @ self.w + 0.5 * ((s * s).sum(1) - ((x * x) @ (self.v * self.v)).sum(1))

    def score(self, texts: list[str | None], hashes: WordHashes) -> np.ndarray:
        if not len(self.w):
            return np.full(len(texts), self.bias)
        m = self.margin(self.design(*featurise(texts, hashes))).astype(float)
        return 1.0 / (1.0 + np.exp(-np.clip(m, -30, 30)))


def constant(p: float) -> Machine:
    return Machine(np.zeros((0, 0)), p, np.zeros(0), np.zeros((0, 0)))


def fit(bags: np.ndarray, stats: np.ndarray, y: np.ndarray, *, rank: int = RANK, steps: int = STEPS, rate: float = 0.05, decay: float = 1e-4, seed: int = 7) -> Machine:
    """Adam on the mean logistic loss, both classes weighted alike."""
    if not len(y) or y.min() == y.max():
        return constant(float(y.mean()) if len(y) else 0.5)
    cuts = np.quantile(stats, np.arange(1, N_BINS) / N_BINS, axis=0).T.astype(np.float32)
    m = Machine(cuts, 0.0, np.zeros(0), np.zeros((0, 0)))
    x = m.design(bags, stats)
    d = x.shape[1]
    rng = np.random.default_rng(seed)
    theta = [np.zeros(1, np.float32), np.zeros(d, np.float32), (rng.standard_normal((d, rank)) * 0.02).astype(np.float32)]
    first, second = [np.zeros_like(t) for t in theta], [np.zeros_like(t) for t in theta]
    weight = np.where(y > 0.5, 0.5 / max(y.mean(), 1e-9), 0.5 / max(1 - y.mean(), 1e-9)) / len(y)
    xx = x * x
    for step in range(1, steps + 1):
        m.bias, m.w, m.v = float(theta[0][0]), theta[1], theta[2]
        s = x @ m.v
        margin = m.bias + x @ m.w + 0.5 * ((s * s).sum(1) - (xx @ (m.v * m.v)).sum(1))
        g = ((1 / (1 + np.exp(-np.clip(margin, -30, 30))) - y) * weight).astype(np.float32)
        grads = [np.array([g.sum()], np.float32), x.T @ g + decay * m.w, x.T @ (g[:, None] * s) - (xx.T @ g)[:, None] * m.v + decay * m.v]
        for k, dk in enumerate(grads):
            first[k] = 0.9 * first[k] + 0.1 * dk
            second[k] = 0.999 * second[k] + 0.001 * dk * dk
            theta[k] = theta[k] - rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    m.bias, m.w, m.v = float(theta[0][0]), theta[1], theta[2]
    return m


def held_out(ident: Column) -> Column:
    return F.crc32(ident.cast("string")) % 3 == 1


def train(docs: DataFrame, labels: DataFrame, *, fit_rows: int = FIT_ROWS, id_col: str = "doc_id") -> Machine:
    """Fit on the ``fit_rows`` labelled, not held-out ids with the smallest hash. An id that carries both labels teaches
    nothing and is left out; one that repeats with the same label counts once, each of its documents as an example."""
    usable = labels.select(F.col(id_col).alias("k"), F.col("quality").cast("int").alias("y")).where(F.col("y").isin(0, 1) & F.col("k").isNotNull())
    agreed = usable.where(~held_out(F.col("k"))).groupBy("k").agg(F.min("y").alias("y"), F.max("y").alias("_other")).where("y = _other").drop("_other")
    chosen = agreed.orderBy(F.xxhash64("k"), "k").limit(fit_rows)
    bound_batches(docs.sparkSession)
    rows = docs.select(F.col(id_col).alias("k"), F.col("text").alias("t")).join(F.broadcast(chosen), "k")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = WordHashes()
        for pdf in batches:
            bags, stats = featurise(list(pdf["t"]), hashes)
            yield pd.DataFrame({"k": pdf["k"], "y": pdf["y"], "bag": [b.tobytes() for b in bags], "stats": list(stats.astype(float))})

    got = rows.mapInPandas(run, f"k {docs.schema[id_col].dataType.simpleString()}, y int, bag binary, stats array<double>").toPandas()
    got = got.sort_values(["k", "bag"], kind="stable")
    if not len(got):
        return constant(0.5)
    bags = np.stack([np.frombuffer(b, np.float32) for b in got["bag"]])
    return fit(bags, np.stack(list(got["stats"])).astype(np.float32), got["y"].to_numpy(np.float32))


def score(spark: SparkSession, docs: DataFrame, machine: Machine, *, id_col: str = "doc_id") -> DataFrame:
    """id, held_out, score, predicted for every document."""
    bound_batches(spark)
    shared = spark.sparkContext.broadcast(machine)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = WordHashes()
        for pdf in batches:
            texts = list(pdf["t"])
            scores = np.concatenate([shared.value.score(texts[i : i + 256], hashes) for i in range(0, len(texts), 256)]) if texts else np.zeros(0)
            yield pd.DataFrame({"k": pdf["k"], "score": scores})

    narrow = docs.select(F.col(id_col).alias("k"), F.col("text").alias("t"))
    out = narrow.mapInPandas(run, f"k {docs.schema[id_col].dataType.simpleString()}, score double")
    return out.select(
        F.col("k").alias(id_col), F.coalesce(held_out(F.col("k")), F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).cast("int").alias("predicted")
    )
