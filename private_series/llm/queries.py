"""One query for each operator, over its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from private_series.llm import chat, licences, lines, mixing, mpeg, pieces, quality, rollups, simhash, topk
from private_series.llm.common import read_table, store

#: A SentencePiece model with byte pieces; another can be passed to the operator.
PIECES = "/opt/tokenizers/piece_bpe_32k.model"
#: A text is kept where its quality score is at least this.
ACCEPT = 0.7


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = store(read_table(spark, sf_dir, "documents").select("doc_id", "source", mixing.word_size().alias("_words")), "mix-docs")
    planned = mixing.plan_copies(docs, F.col("_words"))
    return planned.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).cast("long").alias("taken"), F.col("copies").cast("long").alias("copies"))


def held_out() -> F.Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))


def quality_model(spark: SparkSession, sf_dir: str) -> quality.FactorisationMachine:
    labels = read_table(spark, sf_dir, "labels").where(~held_out()).select("doc_id", F.col("quality").alias("label"))
    return quality.fit_quality(read_table(spark, sf_dir, "documents"), labels)


def op2_quality_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text", "n_chars")
    scored = quality.score_quality(docs, quality_model(spark, sf_dir))
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= ACCEPT).cast("int").alias("predicted"))


def op3_simhash_golay(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(read_table(spark, sf_dir, "documents"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    return lines.dedup_lines(docs).select("doc_id", "n_lines", "n_removed", F.md5("text").alias("kept_md5"))


def op5_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    coded = pieces.decode_pieces(pieces.encode_pieces(docs, PIECES), PIECES, name="decoded")
    return coded.select("doc_id", F.size("ids").cast("long").alias("n_ids"), F.xxhash64("ids").alias("ids_hash"), (F.col("decoded") == F.coalesce("text", F.lit(""))).alias("round_trip"))


def rolled_up(spark: SparkSession, facts: DataFrame, first: str, second: str) -> DataFrame:
    """Four batches: two versions come in (w, p), digits are redacted under the second (r), later exact copies (m) go.

    That copies go is written as: all images go, the first of each text comes back; so no group of copies is ever gathered.
    """
    image = lambda df, v, c: df.select("source", "lang", F.lit(v).alias("version"), F.col(c).alias("tokens"))
    texts = facts.where("m is not null")
    firsts = texts.groupBy("m").agg(F.min(F.struct("doc_id", "source", "lang", "w", "r")).alias("f")).select("f.*")
    changed = facts.where("p <> r")
    rollup = rollups.Rollup(spark)
    rollup.commit("insert first", rollups.signed(after=image(facts, first, "w")))
    insert = rollups.signed(after=image(facts, second, "p"))
    rollup.commit("insert second", insert)
    rollup.commit("redact", rollups.signed(after=image(changed, second, "r"), before=image(changed, second, "p")))
    rollup.commit("insert second", insert)  # a repeated batch has no effect
    both = lambda df: image(df, first, "w").unionByName(image(df, second, "r"))
    rollup.commit("copies", rollups.signed(after=both(firsts), before=both(texts)))
    return rollup.totals()


def op6_token_rollups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts under two byte-pair vocabularies."""
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "source", "lang", F.md5("text").alias("m"), "text", F.regexp_replace("text", "[0-9]+", "").alias("redacted"))
    first, second = "bytes-50k", "bytes-multi-50k"
    facts = store(rollups.token_counts(docs, {"w": (first, "text"), "p": (second, "text"), "r": (second, "redacted")}), "token-facts")
    return rolled_up(spark, facts, first, second)


def pattern_rollups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same batches under two pattern tokenizers, which SQL can check."""
    docs = read_table(spark, sf_dir, "documents")
    first, second = "words-1", "pieces-2"
    count = lambda v, t: F.coalesce(F.regexp_count(t, F.lit(rollups.PATTERNS[v])), F.lit(0)).cast("long")
    facts = docs.select("doc_id", "source", "lang", F.md5("text").alias("m"), count(first, F.col("text")).alias("w"), count(second, F.col("text")).alias("p"), count(second, F.regexp_replace("text", "[0-9]+", "")).alias("r"))
    return rolled_up(spark, store(facts, "token-facts"), first, second)


def op7_chat_perspectives(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every dialogue rendered from each perspective, in parts."""
    rows = store(chat.rotate_perspectives(read_table(spark, sf_dir, "conversations")), "perspectives")
    return chat.render(rows).select("conv_id", "perspective", "part", "slice", "start", "text", "spans")


def chat_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same as rows of turns."""
    return chat.rotate_perspectives(read_table(spark, sf_dir, "conversations"))


def op8_mpeg_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    media = mpeg.media_column(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return mpeg.media_digest(media.drop("text"))


def op9_threshold_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = store(topk.quantise(read_table(spark, sf_dir, "embeddings")), "vectors")
    return topk.top_k(vectors, vectors.where("vec_id % 100 = 0"), 10)


def topk_rows_scored(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many of all other rows the threshold search scored for each query."""
    vectors = store(topk.quantise(read_table(spark, sf_dir, "embeddings")), "vectors")
    found = topk.top_k(vectors, vectors.where("vec_id % 100 = 0"), 10, scored=True)
    return found.groupBy("query_id").agg(F.max("scored").alias("scored")).withColumn("rows", F.lit(vectors.count() - 1))


def op10_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan_licences(read_table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "licence.*")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_mix_sources, op2_quality_fm, op3_simhash_golay, op4_line_dedup, op5_sentencepiece, op6_token_rollups, op7_chat_perspectives, op8_mpeg_audio, op9_threshold_topk, op10_licence_scan, topk_rows_scored, pattern_rollups, chat_turns)
}


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return QUERIES | {"pipeline": pipeline}
