"""The operators as registered queries over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.llm import html_blocks, jaccard_join, lattice_hash, line_runs, mixing, perspectives, pii, piece_lattice, quality_fm, quality_rules
from isoband.sources import table


def op4_html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.extract(spark, table(spark, sf_dir, "pages"))


def op5_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.similar_groups(spark, table(spark, sf_dir, "documents"))


def op6_line_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs from 50 words on: what a shorter run shares is mostly stock phrases of clean documents, which stay as they are."""
    return line_runs.dedup(table(spark, sf_dir, "documents")).select(F.col("_row")["doc_id"].alias("doc_id"), "text", "n_lines", "n_removed")


def op6_line_runs_any(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As op6_line_runs, but a repeated run of any length counts."""
    clean = line_runs.dedup(table(spark, sf_dir, "documents"), min_words=1)
    return clean.select(F.col("_row")["doc_id"].alias("doc_id"), "text", "n_lines", "n_removed")


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.extract(spark, table(spark, sf_dir, "documents"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.assess(table(spark, sf_dir, "documents")).drop("failed_rules")


def op1_quality_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality_fm.score(spark, docs, quality_fm.train(docs, table(spark, sf_dir, "labels")))


def op2_lattice_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice_hash.near_duplicates(spark, table(spark, sf_dir, "embeddings"))


def op3_piece_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_lattice.encode(spark, table(spark, sf_dir, "documents"))


def op3_piece_lattice_decoded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text encoded and decoded again, by the last of its n best segmentations."""
    encoded = piece_lattice.encode(spark, table(spark, sf_dir, "documents"))
    last = F.coalesce(piece_lattice.segmentation(3), piece_lattice.segmentation(2), F.col("ids")).alias("ids")
    return piece_lattice.decode(spark, encoded.select("doc_id", last))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    drawn = mixing.sample(spark, table(spark, sf_dir, "documents"))
    ppm = F.round(F.col("rate") * 1_000_000).cast("long").alias("rate_ppm")
    return drawn.select(F.col("_row")["doc_id"].alias("doc_id"), "source", "lang", "topic", "n_tokens", ppm, "kept")


def op10_perspectives(spark: SparkSession, sf_dir: str) -> DataFrame:
    spans = F.array_join(F.transform("mask", lambda x: F.concat_ws("-", F.get(x, F.lit(0)).cast("string"), F.get(x, F.lit(1)).cast("string"))), ",")
    return perspectives.rotate(table(spark, sf_dir, "conversations")).withColumn("mask", spans)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_quality_fm": op1_quality_fm,
        "op2_lattice_hash": op2_lattice_hash,
        "op3_piece_lattice": op3_piece_lattice,
        "op3_piece_lattice_decoded": op3_piece_lattice_decoded,
        "op4_html_blocks": op4_html_blocks,
        "op5_jaccard_join": op5_jaccard_join,
        "op6_line_runs": op6_line_runs,
        "op6_line_runs_any": op6_line_runs_any,
        "op7_pii": op7_pii,
        "op8_quality_rules": op8_quality_rules,
        "op9_mixing": op9_mixing,
        "op10_perspectives": op10_perspectives,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_piece_lattice_decoded": "SELECT doc_id, coalesce(text, '') AS text FROM documents",
        "op6_line_runs": line_runs.oracle_sql(),
        "op6_line_runs_any": line_runs.oracle_sql(1),
        "op8_quality_rules": quality_rules.oracle_sql(),
        "op9_mixing": mixing.oracle_sql(),
        "op10_perspectives": perspectives.oracle_sql(),
    }
