"""Sealing and summing columns: ciphertexts are BINARY, arithmetic runs on the executors in Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from private_series.crypto.scheme import KeyShare, PublicKey, check_headroom, combine, decode, encode, partial_decrypt


FAN = 32


def seal(series: DataFrame, pk: PublicKey, digits: int = 6, population: int = 1 << 40) -> DataFrame:
    """(series_id, sealed ARRAY<BINARY>): every device seals its own values; one that a sum of ``population`` could wrap around raises."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            check_headroom(population, max((abs(x) for v in b.column(1).to_pylist() for x in v), default=0.0), digits, 0, pk.plain)
            rows = [[pk.bytes_of(pk.encrypt(encode(x, digits, pk.plain))) for x in v] for v in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rows, pa.list_(pa.binary()))], ["series_id", "sealed"])

    return series.select("series_id", "values").mapInArrow(run, "series_id string, sealed array<binary>")


def homomorphic_sum(sealed: DataFrame, pk: PublicKey) -> DataFrame:
    """One row: entry-wise product of all ciphertexts, inside each task, then over FAN parts of the tasks' products, then over theirs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: list[int] | None = None
        for b in batches:
            for row in b.column(0).to_pylist():
                v = [int.from_bytes(x, "big") for x in row]
                total = v if total is None else [pk.add(a, c) for a, c in zip(total, v, strict=True)]
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([[pk.bytes_of(x) for x in total]], pa.list_(pa.binary()))], ["sealed"])

    once = sealed.select("sealed").mapInArrow(run, "sealed array<binary>")
    return once.repartition(FAN).mapInArrow(run, "sealed array<binary>").repartition(1).mapInArrow(run, "sealed array<binary>")


def seal_partition_sums(series: DataFrame, pk: PublicKey, n: int, digits: int = 6) -> DataFrame:
    """Sealed at the partition: one ciphertext vector a task.  Trusts the executor; for sizes at which sealing records is out of reach."""
    parts = series.groupBy(F.spark_partition_id().alias("series_id")).agg(F.array(*[F.sum(F.col("values")[j]) for j in range(n)]).alias("values"))
    return seal(parts.withColumn("series_id", F.col("series_id").cast("string")), pk, digits)


def register_scheme(spark: SparkSession, pk: PublicKey, shares: list[KeyShare] = (), digits: int = 6) -> None:
    """SQL functions under a key: seal(double), hadd(binary, binary), unseal_part(binary, share index), unseal(map of parts), and the aggregate hsum(binary).

    Key shares stay inside the functions.  hsum takes a group in batches; sums over everything belong to ``homomorphic_sum``.
    """
    by_index = {s.index: s for s in shares}
    number = lambda c: int.from_bytes(c, "big")

    @F.pandas_udf("binary")
    def seal_value(v: pd.Series) -> pd.Series:
        return v.map(lambda x: None if x is None or x != x else pk.bytes_of(pk.encrypt(encode(x, digits, pk.plain))))

    @F.pandas_udf("binary")
    def hadd(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else pk.bytes_of(pk.add(number(x), number(y))) for x, y in zip(a, b, strict=True)], dtype=object)

    @F.pandas_udf("binary")
    def unseal_part(c: pd.Series, share: pd.Series) -> pd.Series:
        return pd.Series([None if x is None else pk.bytes_of(partial_decrypt(number(x), by_index[k], pk)[1]) for x, k in zip(c, share, strict=True)], dtype=object)

    @F.pandas_udf("double")
    def unseal(parts: pd.Series) -> pd.Series:
        return parts.map(lambda m: None if m is None else decode(combine([(int(k), number(c)) for k, c in dict(m).items()], pk), digits, pk.plain))

    @F.pandas_udf("binary")
    def hsum(c: pd.Series) -> bytes:
        total = pk.basis(0)
        for x in c.dropna():
            total = pk.add(total, number(x))
        return pk.bytes_of(total)

    for name, f in (("seal", seal_value), ("hadd", hadd), ("unseal_part", unseal_part), ("unseal", unseal), ("hsum", hsum)):
        spark.udf.register(name, f)
