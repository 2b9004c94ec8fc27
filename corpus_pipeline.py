"""From raw documents to token ids, in five stages.

Each stage takes (spark, docs, sf_dir) and works on all rows that its predecessor kept.  ``run`` writes
each result as Parquet to the shared folder and reads it again as the next one's documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from private_series.llm import lines, mixing, pieces, quality, simhash
from private_series.llm.common import WORD, free_name, read_table, set_aside, store
from private_series.llm.queries import ACCEPT, PIECES, quality_model


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score is at least ACCEPT."""
    score = free_name(docs, "score")
    return quality.score_quality(docs, quality_model(spark, sf_dir), score).where(F.col(score) >= ACCEPT).drop(score)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without lines that resemble earlier ones by their words; documents of which nothing but blanks is left go."""
    inside, hidden = set_aside(docs, ("n_lines", "n_removed"))
    cut = lines.dedup_lines(inside)
    kept = cut.where((F.col("n_removed") == 0) | F.col("text").rlike(WORD))
    kept = kept.withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text")).otherwise(F.col("n_chars")).cast("long"))
    return kept.select(*[F.col(f"`{hidden.get(c, c)}`").alias(c) for c in docs.columns])


def keep_one_near_copy(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each group of near copies."""
    return simhash.keep_one(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix of sources takes it."""
    return mixing.mix_sources(docs)


def tokenise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, source, lang, n_ids and ids of each document of the mix."""
    coded = pieces.encode_pieces(docs, PIECES)
    return coded.select("doc_id", "source", "lang", F.size("ids").cast("long").alias("n_ids"), "ids")


STAGES = [
    ("quality", keep_quality),
    ("lines", drop_repeated_lines),
    ("near_copies", keep_one_near_copy),
    ("mix", mix),
    ("pieces", tokenise),
]

#: SQL can't express the classifier, the fingerprints or the segmentation; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = store(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
