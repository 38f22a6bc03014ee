"""A corpus pipeline: quality rules, line dedup, n-gram Jaccard join, mixing to target weights, SentencePiece pieces.

Each stage takes (spark, docs, sf_dir) and works on everything that the stage before it kept; all but the last
return the columns of ``documents``. Rows with one doc_id are one document. Nulls, empty and very long texts are
treated as the operators' docstrings say.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.llm import jaccard_join, line_runs, mixing, piece_lattice, quality_rules
from isoband.llm.common import cut

BROADCAST_IDS = 1_000_000


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass every quality rule."""
    return quality_rules.keep_good(docs)


def without_repeated_runs(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without later copies of repeated line runs; a document that was copies alone goes."""
    clean = line_runs.dedup(docs)
    whole = (F.col("n_removed") == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]")
    fields = [
        F.col("text") if c == "text" else F.length("text").cast("long").alias("n_chars") if c == "n_chars" else F.col("_row")[c].alias(c)
        for c in docs.columns
    ]
    return clean.where(whole).select(*fields)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document (the smallest doc_id) of each group that the Jaccard join links."""
    groups = jaccard_join.similar_groups(spark, docs)
    others = cut(groups.where("component_id <> doc_id").select("doc_id").distinct())
    if others.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS:
        others = F.broadcast(others)
    return docs.join(others, "doc_id", "left_anti").select(*docs.columns)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents drawn by calibrated probabilities."""
    return mixing.sample(spark, docs).where("kept").select(*[F.col("_row")[c].alias(c) for c in docs.columns])


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids, scores and the exact round trip of every text."""
    return piece_lattice.encode(spark, docs)


STAGES = [
    ("quality_rules", good_documents),
    ("line_runs", without_repeated_runs),
    ("jaccard_join", one_of_each_group),
    ("mixing", mixed),
    ("piece_lattice", pieces),
]

#: The piece lattice is beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir.rstrip('/')}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = cut(docs)
    return docs
