"""Assignment to the nearest centroid, and per-cluster totals.

Three physical forms of one operator.  ``sql``: cross with the broadcast centroids (k rows, a size
fixed by the parameter) and take the least; the twin of the SQL oracle.  ``expr``: one least(struct, ...) inside codegen, for small k * n.
``kernel``: an Arrow kernel with one matrix product a batch, the form for large tables; its totals
variant emits at most k rows a task for each set of centroids, so the shuffle does not grow with the rows.

Edge cases, alike in all forms: a series that is null, has another length than the centroids, or holds a null or NaN gets a null
cluster and a null distance and takes no part in totals (``left_out`` counts such series).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EXPR_LIMIT = 64  # k * n beyond which generated code outgrows a method


def matrix(column: pa.Array, n: int) -> tuple[np.ndarray, np.ndarray | None]:
    """Whole series of a list column as a (rows, n) array, without a copy per value, and their row numbers (None: all rows)."""
    flat = column.flatten()
    if not column.null_count and not flat.null_count and len(flat) == len(column) * n:
        x = flat.to_numpy(zero_copy_only=False).reshape(len(column), n)
        lengths = np.diff(column.offsets.to_numpy())
        if not np.isnan(x).any() and (lengths == n).all():
            return x, None
    good, rows = [], []
    for k, v in enumerate(column.to_pylist()):
        if v is not None and len(v) == n and all(x is not None and x == x for x in v):
            good.append(k)
            rows.append(v)
    return np.array(rows, float).reshape(-1, n), np.array(good, np.int64)


def left_out(series: DataFrame, n: int) -> DataFrame:
    """One row: how many series take no part, and of how many."""
    whole = (F.size("values") == n) & F.forall("values", lambda x: x.isNotNull() & ~F.isnan(x))
    return series.agg(F.coalesce(F.sum(F.when(whole, 0).otherwise(1)), F.lit(0)).cast("long").alias("left_out"), F.count(F.lit(1)).alias("series"))


def nearest(x: np.ndarray, centroids: np.ndarray, norms: np.ndarray) -> np.ndarray:
    """Number of the nearest centroid.  What a product's rounding can't tell apart is settled by the distances themselves."""
    score = (x @ centroids.T - 0.5 * norms)[:, None]
    best = score.argmax(2)
    close, _ = close_calls(score, best, (x * x).sum(1), norms[None])
    if len(close):
        best[close, 0] = settle(x[close], centroids)
    return best[:, 0]


def close_calls(score: np.ndarray, best: np.ndarray, squares: np.ndarray, norms: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, set) where another centroid's score is within rounding of the best; the best scores are overwritten."""
    at = best[:, :, None]
    top = np.take_along_axis(score, at, 2)
    np.put_along_axis(score, at, -np.inf, 2)
    near = np.take_along_axis(norms, best.T, 1).T
    return np.nonzero(top[:, :, 0] - score.max(2) <= 1e-12 * (1.0 + squares[:, None] + near))


def settle(x: np.ndarray, centroids: np.ndarray) -> np.ndarray:
    """The nearest by squared differences added entry by entry, as the other forms and SQL add them; ties go to the first."""
    d = np.zeros((len(x), len(centroids)))
    for j in range(x.shape[1]):
        d += (x[:, j, None] - centroids[None, :, j]) ** 2
    return d.argmin(1)


def assign(series: DataFrame, ids: list[int], centroids: np.ndarray, method: str = "auto") -> DataFrame:
    """series with cluster_id and dist2; ties go to the lowest id."""
    order = np.argsort(ids)
    ids, c = [int(ids[k]) for k in order], np.asarray(centroids, float)[order]
    if method == "auto":
        method = "expr" if c.size <= EXPR_LIMIT else "kernel"
    if method == "sql":
        spark = series.sparkSession
        small = spark.createDataFrame([(i, x.tolist()) for i, x in zip(ids, c, strict=True)], "cluster_id int, centroid array<double>")
        d2 = F.aggregate(F.zip_with("values", "centroid", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x)
        best = series.crossJoin(F.broadcast(small)).groupBy("series_id").agg(F.min(F.struct(d2.alias("d"), F.col("cluster_id"))).alias("b"))
        return _whole_only(series.join(best, "series_id").select(*series.columns, F.col("b.d").alias("dist2"), F.col("b.cluster_id").alias("cluster_id")), series.columns, c.shape[1])
    if method == "expr":
        d = lambda x: sum(((F.get("values", F.lit(j)) - float(x[j])) * (F.get("values", F.lit(j)) - float(x[j])) for j in range(1, len(x))), (F.get("values", F.lit(0)) - float(x[0])) * (F.get("values", F.lit(0)) - float(x[0])))
        options = [F.struct(d(x).alias("d"), F.lit(i).alias("i")) for i, x in zip(ids, c, strict=True)]
        best = F.least(*options) if len(options) > 1 else options[0]
        return _whole_only(series.select(*series.columns, best.alias("best")).select(*series.columns, F.col("best.d").alias("dist2"), F.col("best.i").alias("cluster_id")), series.columns, c.shape[1])
    shipped = series.sparkSession.sparkContext.broadcast((np.array(ids, np.int32), c, (c * c).sum(1)))
    at = series.columns.index("values")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, cents, norms = shipped.value
        for b in batches:
            x, rows = matrix(b.column(at), cents.shape[1])
            best = nearest(x, cents, norms)
            found, far = pa.array(names[best]), pa.array(((x - cents[best]) ** 2).sum(1))
            if rows is not None:  # back to their rows, null elsewhere
                back = np.full(len(b), -1, np.int64)
                back[rows] = np.arange(len(rows))
                back = pa.array(back, mask=back < 0)
                found, far = found.take(back), far.take(back)
            yield pa.RecordBatch.from_arrays([*b.columns, found, far], [*b.schema.names, "cluster_id", "dist2"])

    from pyspark.sql.types import DoubleType, IntegerType, StructType

    schema = StructType(list(series.schema.fields)).add("cluster_id", IntegerType()).add("dist2", DoubleType())
    return series.mapInArrow(run, schema)


def _whole_only(assigned: DataFrame, columns: list[str], n: int) -> DataFrame:
    whole = (F.size("values") == n) & F.col("dist2").isNotNull() & ~F.isnan("dist2")
    return assigned.select(*columns, F.when(whole, F.col("cluster_id")).alias("cluster_id"), F.when(whole, F.col("dist2")).alias("dist2"))


def total_many(series: DataFrame, sets: list[tuple[list[int], np.ndarray]], absent: list[tuple[str, float] | None] | None = None) -> DataFrame:
    """(run, cluster_id, cnt, sumsq, sum): totals of the series under each of several sets of (ids, centroids), in one scan.

    Assignment and partial sums are fused: one matrix product for a block of rows serves all sets.  absent: for each set a column
    of series with uniforms and the share of series that stay away from it.
    """
    n, most = sets[0][1].shape[1], max(len(ids) for ids, _ in sets)
    order = [np.argsort(ids) for ids, _ in sets]
    names = np.array([[*np.array(ids, np.int32)[o], *[-1] * (most - len(ids))] for (ids, _), o in zip(sets, order, strict=True)], np.int32)
    cents = np.zeros((len(sets), most, n))
    bias = np.full((len(sets), most), -np.inf)  # places without a centroid are never nearest
    for k, ((ids, c), o) in enumerate(zip(sets, order, strict=True)):
        cents[k, : len(ids)] = np.asarray(c, float)[o]
        bias[k, : len(ids)] = -0.5 * (cents[k, : len(ids)] ** 2).sum(1)
    shares = [(k, *a) for k, a in enumerate(absent or []) if a and a[1] > 0]
    uniforms = sorted({c for _, c, _ in shares})
    whole = np.column_stack([cents.reshape(-1, n), bias.ravel()])  # the last column meets a constant 1
    shipped = series.sparkSession.sparkContext.broadcast((names, whole, shares))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, whole, shares = shipped.value
        m, k = names.shape
        norms, sizes = -2.0 * whole[:, n].reshape(m, k), np.isfinite(whole[:, n]).reshape(m, k).sum(1)
        sums, counts, squares = np.zeros((m, n, k)), np.zeros((m, k)), np.zeros((m, k))
        step = max(64, 4_000_000 // (m * k))
        for b in batches:
            x, rows = matrix(b.column(0), n)
            away = {}
            for s, c, q in shares:
                u = b.column(1 + uniforms.index(c)).to_numpy(zero_copy_only=False)
                away[s] = (u if rows is None else u[rows]) < q
            for first in range(0, len(x), step):
                part = x[first : first + step]
                score = (np.column_stack([part, np.ones(len(part))]) @ whole.T).reshape(len(part), m, k)
                at = score.argmax(2)
                entries, square = np.ascontiguousarray(part.T), (part * part).sum(1)
                close, of = close_calls(score, at, square, norms)
                for s in np.unique(of):
                    tied = close[of == s]
                    at[tied, s] = settle(part[tied], whole[s * k : s * k + sizes[s], :n])
                for s in range(m):
                    own, some, sq = at[:, s], entries, square
                    if s in away:
                        here = ~away[s][first : first + step]
                        own, some, sq = own[here], entries[:, here], square[here]
                    counts[s] += np.bincount(own, minlength=k)
                    squares[s] += np.bincount(own, sq, minlength=k)
                    for d in range(n):
                        sums[s, d] += np.bincount(own, some[d], minlength=k)
        used, at = np.nonzero(counts)
        found = [pa.array(used.astype(np.int32)), pa.array(names[used, at]), pa.array(counts[used, at]), pa.array(squares[used, at]), pa.array(sums.transpose(0, 2, 1)[used, at].tolist(), pa.list_(pa.float64()))]
        yield pa.RecordBatch.from_arrays(found, ["run", "cluster_id", "cnt", "sumsq", "sum"])

    parts = series.select("values", *uniforms).mapInArrow(run, "run int, cluster_id int, cnt double, sumsq double, sum array<double>")
    return parts.groupBy("run", "cluster_id").agg(F.sum("cnt").alias("cnt"), F.sum("sumsq").alias("sumsq"), F.array(*[F.sum(F.col("sum")[j]) for j in range(n)]).alias("sum"))


def assign_and_total(series: DataFrame, ids: list[int], centroids: np.ndarray) -> DataFrame:
    """(cluster_id, cnt, sumsq, sum) after assignment, for one set of centroids."""
    return total_many(series, [(ids, np.asarray(centroids, float))]).drop("run")


def cluster_totals(assigned: DataFrame, n: int) -> DataFrame:
    """(cluster_id, cnt, sumsq, sum) of assigned series, by built-in aggregates alone."""
    v = F.col("values")
    squares = F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x)
    return assigned.where("cluster_id is not null").groupBy("cluster_id").agg(F.count(F.lit(1)).cast("double").alias("cnt"), F.sum(squares).alias("sumsq"), F.array(*[F.sum(v[j]) for j in range(n)]).alias("sum"))


def nearest_m(series: DataFrame, ids: list[int], centroids: np.ndarray, m: int) -> DataFrame:
    """series with the m nearest centroids in order: array of (d, i)."""
    c = np.asarray(centroids, float)
    d = lambda x: sum(((F.get("values", F.lit(j)) - float(x[j])) ** 2 for j in range(len(x))), F.lit(0.0))
    return series.withColumn("nearest", F.slice(F.array_sort(F.array(*[F.struct(d(x).alias("d"), F.lit(int(i)).alias("i")) for i, x in zip(ids, c, strict=True)])), 1, m))


def describe_clusters(assigned: DataFrame, n: int) -> DataFrame:
    """Clusters by intension: count, and mean, least, greatest and deviation of each entry."""
    rows = assigned.select("cluster_id", F.posexplode("values").alias("dim", "v"))
    return rows.groupBy("cluster_id", "dim").agg(F.count(F.lit(1)).alias("cnt"), F.avg("v").alias("mean"), F.min("v").alias("low"), F.max("v").alias("high"), F.stddev_pop("v").alias("dev"))
