"""Series built from the tables: one aggregation each, no pivot scan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from private_series.functions.vectors import clip, smooth_circular
from private_series.prng import u01
from private_series.sources.tables import load

PROFILE_SCALE, GROWTH_SCALE, PRICE_SCALE = 100.0, 1500.0, 105000.0
GROWTH_START, GROWTH_DAYS = "1995-01-01", 7 * 365


def to_series(df: DataFrame, keys: list[str], bucket: Column, value: Column, n: int, how: str = "sum", fill: float | str = 0.0, order: Column | None = None) -> DataFrame:
    """One row for each entity with values[n]: n conditional aggregates in one shuffle.

    how: sum, avg, count, or last (the value at the greatest ``order``).  fill: a number, "last" (the entry
    before, 0 at the start) or "mean" (of the entity's own entries), for buckets without rows.
    """
    b = df.select(*keys, bucket.alias("_b"), value.alias("_v"), (F.lit(0) if order is None else order).alias("_o"))

    def entry(j: int) -> Column:
        v = F.when(F.col("_b") == j, F.col("_v"))
        if how == "last":
            return F.max_by(v, F.when(v.isNotNull(), F.col("_o")))
        return F.nullif(F.count(v), F.lit(0)) if how == "count" else {"sum": F.sum, "avg": F.avg}[how](v)

    cells = b.groupBy(*keys).agg(F.array(*[entry(j).cast("double") for j in range(n)]).alias("_cells"))
    return cells.select(*keys, filled(F.col("_cells"), fill).alias("values"))


def filled(v: Column, fill: float | str) -> Column:
    """An array without nulls."""
    known = lambda a: F.filter(a, lambda x: x.isNotNull())
    if fill == "last":
        return F.transform(v, lambda x, i: F.coalesce(x, F.try_element_at(known(F.slice(v, 1, i + 1)), F.lit(-1)), F.lit(0.0)))
    if fill == "mean":
        mean = F.aggregate(known(v), F.lit(0.0), lambda s, x: s + x, lambda s: F.try_divide(s, F.size(known(v))))
        return F.transform(v, lambda x: F.coalesce(x, mean, F.lit(0.0)))
    return F.transform(v, lambda x: F.coalesce(x, F.lit(float(fill))))


def events_profile(spark: SparkSession, sf_dir: str, raw: bool = False) -> DataFrame:
    """User-days by hour: sums; smoothed over 5 hours as a load profile (unless raw), scaled and clipped to [0, 1]."""
    e = load(spark, sf_dir, "events", "user_id", "ts", "value")
    days = to_series(e.withColumn("day", F.to_date("ts")), ["user_id", "day"], F.hour("ts"), F.col("value"), 24)
    v = F.col("values") if raw else smooth_circular(F.col("values"), 4, 24)
    scaled = F.transform(v, lambda x: x / (200.0 if raw else PROFILE_SCALE))
    return days.select(F.concat_ws(":", F.col("user_id").cast("string"), F.col("day").cast("string")).alias("series_id"), clip(scaled, 0.0, 1.0).alias("values"))


def growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts by 20 equal stretches of time: cumulative quantity, scaled and clipped."""
    li = load(spark, sf_dir, "lineitem", "l_partkey", "l_shipdate", "l_quantity")
    bucket = F.least(F.lit(19), F.floor(F.datediff("l_shipdate", F.lit(GROWTH_START).cast("date")) * 20 / GROWTH_DAYS)).cast("int")
    s = to_series(li, ["l_partkey"], bucket, F.col("l_quantity"), 20)
    return s.select(F.col("l_partkey").cast("string").alias("series_id"), clip(F.transform(cumulative(F.col("values")), lambda x: x / GROWTH_SCALE), 0.0, 1.0).alias("values"))


def cumulative(v: Column) -> Column:
    return F.transform(v, lambda x, i: F.aggregate(F.slice(v, 1, i + 1), F.lit(0.0), lambda s, y: s + y))


def points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantity and price of lines as points in the unit square; their entries have no order."""
    li = load(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice")
    key = F.concat_ws("-", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.col("l_quantity").cast("int"), F.round(F.col("l_extendedprice") * 100).cast("long"))
    return li.select(key.alias("series_id"), F.array(F.col("l_quantity") / 50, F.col("l_extendedprice") / PRICE_SCALE).alias("values"))


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings shifted into [0, 1]."""
    e = load(spark, sf_dir, "embeddings", "vec_id", "embedding")
    return e.select(F.col("vec_id").cast("string").alias("series_id"), F.transform("embedding", lambda x: (x.cast("double") + 1) / 2).alias("values"))


def replicate(series: DataFrame, times: int, amplitude: float, seed: int = 42) -> DataFrame:
    """Each series ``times`` times with uniform jitter of +- amplitude on each entry; copy 0 is the series itself."""
    rows = series.withColumn("replica", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    key = F.concat_ws(":", F.lit(str(seed)), "series_id", "replica")
    jitter = lambda x, j: F.when(F.col("replica") == 0, x).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), x + (u01(key, j) * 2 - 1) * amplitude)))
    # in two steps: inside a lambda, series_id would be taken for the new column of that name
    moved = rows.withColumn("values", F.transform("values", jitter))
    return moved.withColumn("series_id", F.concat_ws("#", "series_id", "replica")).select("series_id", "values")


def sample_series(series: DataFrame, m: int, seed: int = 42) -> DataFrame:
    return series.orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col("series_id").cast("string")))).limit(m)


def bound_contributions(df: DataFrame, unit: str, m: int, seed: int = 42) -> DataFrame:
    """At most m series of each person, picked by a seeded hash; sensitivity is then m times one series'."""
    w = Window.partitionBy(unit).orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col("series_id").cast("string"))))
    return df.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= m).drop("_r")


def rescale(v: Column, lo: float, hi: float) -> Column:
    """Into [0, 1] by public constants."""
    return F.transform(v, lambda x: (x - lo) / (hi - lo))


def explode_series(series: DataFrame) -> DataFrame:
    return series.select("series_id", F.posexplode("values").alias("dim", "value"))


def implode_series(rows: DataFrame) -> DataFrame:
    return rows.groupBy("series_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("dim", "value"))), lambda x: x["value"]).alias("values"))
