"""Mixing sources to target weights by systematic sampling.

Every document of a source has the same expected number of copies, target / source size.  The
documents of a source stand in one order, size class first, so that the sample is spread over
short and long ones; the running sum of expected copies, plus one random offset for the source,
is a line on which a document is taken once for each integer it crosses.  The words taken from a
source thus miss its target by about one document at most.

The running sum never puts a source into one task.  Rows are dealt to cells (source, size class,
leading hash digits); counts of cells and of classes give each cell its start; a row number
within its cell does the rest.  The number of digits grows with the rows, so a cell holds about CELL of them at most, in a source
that holds a third of all rows too; only rows of one doc_id share a cell whatever their number.

Edge cases: null or empty text has size 0 and takes part with no words; a null source is a
source of its own, last in order; a null doc_id hashes as the empty string; repeated rows are
sampled one by one; an empty table gives an empty mix; other columns pass
through (plan_copies replaces columns named as its own; names that start with an underscore are reserved).
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from private_series.llm.common import WORD, set_aside, store

DIGITS, CELL = (2, 7), 100_000
OUT = ("size", "source_size", "target", "copies")
#: Columns of the plan's own; mix_sources sets columns of docs with these names aside.
RESERVED = ("_size", "_key", "_class", "_hash", "_sub", "_rank", "_start", "_offset", "_i")


def word_size(text="text") -> F.Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def _keyed(docs: DataFrame, size: F.Column, digits: int) -> DataFrame:
    bits = F.length(F.bin("_size"))
    return (
        docs.withColumn("_size", size)
        .withColumn("_key", F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")))
        .withColumn("_class", F.when(F.col("_size") < 8, F.col("_size")).otherwise(bits * 8 + F.expr("cast(shiftright(_size, length(bin(_size)) - 4) as int) & 7")).cast("int"))
        .withColumn("_hash", F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
        .withColumn("_sub", F.substring("_hash", 1, digits))
    )


def source_targets(sizes: DataFrame, weights: Sequence[float] = (3, 1, 2), share: float = 1.5, max_repeat: float = 2.0) -> DataFrame:
    """(_key, source_size, target): share of all words, split by weight, none above max_repeat times its size.

    Sharing the excess again and again ends where target = min(cap, level * weight) for one level.
    With the sources ordered by cap / weight, the level is the largest of those that hold if
    exactly the first 0, 1, 2, ... sources are capped, so window sums give it without a loop.
    One row per source is sorted in one task.
    """
    whole = Window.partitionBy(F.lit(0))
    by_name = Window.partitionBy(F.lit(0)).orderBy("_last", "_key")
    before = Window.partitionBy(F.lit(0)).orderBy("_ratio", "_key").rowsBetween(Window.unboundedPreceding, -1)
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int"))
    level = (F.lit(share) * F.sum("source_size").over(whole).cast("double") - F.coalesce(F.sum("_cap").over(before), F.lit(0.0))) / (F.sum("_w").over(whole) - F.coalesce(F.sum("_w").over(before), F.lit(0.0)))
    return (
        sizes.groupBy("_key")
        .agg(F.sum("_size").alias("source_size"))
        .withColumn("_last", (F.col("_key") == "n").cast("int"))
        .withColumn("_w", w)
        .withColumn("_cap", F.col("source_size").cast("double") * max_repeat)
        .withColumn("_ratio", F.col("_cap") / F.col("_w"))
        .withColumn("_level", level)
        .withColumn("_level", F.max("_level").over(whole))
        .select("_key", "source_size", F.least("_cap", F.col("_level") * F.col("_w")).alias("target"))
    )


def plan_copies(docs: DataFrame, size: F.Column | None = None, weights: Sequence[float] = (3, 1, 2), share: float = 1.5, max_repeat: float = 2.0, seed: str = "mix") -> DataFrame:
    """docs with size, source_size, target and copies (how often the mix takes the row).

    size: long column, words of the text by default.  Rows of docs are shuffled once, to their
    cells; pass narrow rows where the text is not needed afterwards.
    """
    size = word_size() if size is None else size
    narrow = store(_keyed(docs.select("doc_id", "source", size.alias("_given")), F.col("_given"), DIGITS[1]).select("_key", "_class", "_sub", "_size"), "mix-sizes")
    digits = next(d for d in range(DIGITS[0], DIGITS[1] + 1) if d == DIGITS[1] or narrow.count() <= CELL * 16**d)
    narrow = narrow.withColumn("_sub", F.substring("_sub", 1, digits))
    cells = narrow.groupBy("_key", "_class", "_sub").agg(F.count(F.lit(1)).alias("_n"))
    classes = cells.groupBy("_key", "_class").agg(F.sum("_n").alias("_n"))
    earlier = lambda keys, order: F.coalesce(F.sum("_n").over(Window.partitionBy(*keys).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = (
        cells.withColumn("_in_class", earlier(["_key", "_class"], "_sub"))
        .join(classes.select("_key", "_class", earlier(["_key"], "_class").alias("_in_source")), ["_key", "_class"])
        .join(source_targets(narrow, weights, share, max_repeat), "_key")
        .withColumn("_offset", (F.conv(F.substring(F.md5(F.concat(F.lit(seed + ":"), F.col("_key"))), 1, 13), 16, 10).cast("double") + 0.5) / F.lit(2.0**52))
        .select("_key", "_class", "_sub", (F.col("_in_class") + F.col("_in_source")).alias("_start"), "source_size", "target", "_offset")
    )
    docs = docs.drop(*OUT)
    rank = F.row_number().over(Window.partitionBy("_key", "_class", "_sub").orderBy("_hash", "doc_id", "_size"))
    each = F.coalesce(F.try_divide("target", F.col("source_size").cast("double")), F.lit(0.0))
    upto = lambda k: F.floor(k.cast("double") * each + F.col("_offset"))
    return (
        _keyed(docs, size, digits)
        .withColumn("_rank", rank)
        .join(starts, ["_key", "_class", "_sub"])
        .withColumn("_rank", F.col("_rank") + F.col("_start"))
        .withColumn("copies", upto(F.col("_rank")) - upto(F.col("_rank") - 1))
        .withColumnRenamed("_size", "size")
        .drop("_key", "_class", "_sub", "_hash", "_rank", "_start", "_offset")
    )


def mix_sources(docs: DataFrame, **how) -> DataFrame:
    """The mix itself: each row of docs as often as it is taken, columns as in docs."""
    inside, hidden = set_aside(docs, (*OUT, *RESERVED))
    planned = plan_copies(inside, **how).where("copies > 0")
    repeated = planned.withColumn("_i", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return repeated.select(*[F.col(f"`{hidden.get(c, c)}`").alias(c) for c in docs.columns])
