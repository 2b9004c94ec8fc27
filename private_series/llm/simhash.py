"""SimHash near-duplicates by Golay-code fuzzy hashing.

Fingerprint: texts in lower case (A to Z only), word shingles, each hashed with XXH64 (seed 42);
a bit is set if it is set in over half the hashes, repeats included.

Links: two fingerprints that differ in at most 2 of 64 bits.  The 64 bits are three segments of 22,
21 and 21 bits.  With 2 errors or fewer one segment has none, and the next one has at most 2, so
its lists of Golay codewords within 4 share one (see golay.py).  Keys are (segment number, its
bits, codeword index of the next segment): 16 on average for a fingerprint.  Fingerprints that share
a key are joined and verified by counting differing bits.

Equal fingerprints are one node.  A key shared by more than CAP different fingerprints would make
pairs with the square of their number; its members instead emit the 65 words within 1 of
themselves.  Members differ in 2 bits or fewer exactly if they share such a word, at most 65
members share one, and each word links them to the least: no link is lost, and the cost is linear.

Edge cases: null and empty texts have fingerprint 0 and link like any other; fewer words than a
shingle count as one shingle; a null doc_id is a row like others, and a component's id is its
smallest doc_id that is not null; an empty table gives no rows; extra columns pass through.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from private_series.llm.common import store, utf8
from private_series.llm.components import connected_components
from private_series.llm.golay import near_codewords

SEED, CAP, PIECE = 42, 16, 1 << 16
#: Start and width of each segment.
SEGMENTS = ((0, 22), (22, 21), (43, 21))


def fingerprint(text: bytes | None, width: int = 3) -> int:
    """The unsigned 64-bit SimHash of a text."""
    words = (text or b"").lower().split()
    if not words:
        return 0
    n = max(1, len(words) - width + 1)
    ones = np.zeros(64, np.int64)
    for start in range(0, n, PIECE):  # memory stays bounded for very long texts
        part = [b" ".join(words[i : i + width]) for i in range(start, min(n, start + PIECE))]
        h = np.array([xxhash.xxh64_intdigest(s, SEED) for s in part], dtype="<u8")
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def add_fingerprint(docs: DataFrame, width: int = 3, name: str = "_fp") -> DataFrame:
    """docs with the fingerprint as a (signed) long."""

    @F.pandas_udf("long")
    def fp(texts: pd.Series) -> pd.Series:
        return pd.Series(np.array([fingerprint(None if t is None else t.encode(), width) for t in texts], np.uint64).view(np.int64))

    return docs.withColumn(name, fp(F.coalesce(F.col("text"), F.lit(""))))


def golay_keys(fps: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(fingerprint, key) rows of unsigned fingerprints."""
    parts = [((fps >> np.uint64(at)) & np.uint64((1 << width) - 1)).astype(np.int64) for at, width in SEGMENTS]
    out, keys = [], []
    for k, exact in enumerate(parts):
        row, codeword = near_codewords(parts[(k + 1) % len(parts)])
        out.append(fps[row])
        keys.append(np.int64(k) << 40 | exact[row] << 12 | codeword)
    return np.concatenate(out), np.concatenate(keys)


def _key_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        fps, keys = golay_keys(b.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64))
        yield pa.RecordBatch.from_arrays([pa.array(fps.view(np.int64)), pa.array(keys)], ["fp", "key"])


def fingerprint_links(fps: DataFrame) -> DataFrame:
    """(a, b): links between the different fingerprints of column fp, enough for their components."""
    keyed = fps.select("fp").mapInArrow(_key_batches, "fp long, key long")
    sizes = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    shared = store(keyed.join(sizes, "key"), "golay-keys")
    small = shared.where(F.col("n") <= CAP)
    pairs = (
        small.select("key", F.col("fp").alias("a"))
        .join(small.select("key", F.col("fp").alias("b")), "key")
        .where("a < b and bit_count(a ^ b) <= 2")
        .select("a", "b")
    )
    flips = F.array(F.lit(0).cast("long"), *[F.lit((1 << k) if k < 63 else -(1 << 63)).cast("long") for k in range(64)])
    balls = (
        shared.where(F.col("n") > CAP)
        .select("fp")
        .distinct()
        .select("fp", F.explode(flips).alias("_flip"))
        .select("fp", F.col("fp").bitwiseXOR(F.col("_flip")).alias("near"))
        .groupBy("near")
        .agg(F.min("fp").alias("a"), F.collect_set("fp").alias("members"))
        .where(F.size("members") > 1)
        .select("a", F.explode("members").alias("b"))
        .where("a <> b")
    )
    return pairs.union(balls).distinct()


def near_duplicates(docs: DataFrame, width: int = 3) -> DataFrame:
    """(doc_id, fingerprint, component_id), one row for each row of docs."""
    rows = store(add_fingerprint(docs.select("doc_id", "text"), width).select("doc_id", F.col("_fp").alias("fp")), "fingerprints")
    nodes = rows.groupBy("fp").agg(F.min("doc_id").alias("first"))
    labels = connected_components(fingerprint_links(nodes))
    labelled = nodes.join(labels.withColumnRenamed("node", "fp"), "fp", "left").withColumn("label", F.coalesce("label", "fp"))
    ids = labelled.groupBy("label").agg(F.min("first").alias("component_id"))
    found = labelled.join(ids, "label").select("fp", "component_id")
    return rows.join(found, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, width: int = 3) -> DataFrame:
    """docs without the rows whose doc_id is not the id of their component.

    Rows of one doc_id and one text give one row; other rows under a kept doc_id stay.
    """
    found = near_duplicates(docs, width).groupBy("doc_id")
    kept = found.agg(F.max(F.col("doc_id").eqNullSafe(F.col("component_id"))).alias("keep"), F.count(F.lit(1)).alias("rows")).where("keep").select(F.col("doc_id").alias("kept_id"), "rows")
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), "doc_id", "text")
    joined = whole.join(kept, F.col("doc_id").eqNullSafe(F.col("kept_id")))
    repeated = joined.where("rows > 1").withColumn("digest", F.md5("text")).dropDuplicates(["doc_id", "digest"]).select("row")
    return joined.where("rows = 1").select("row").union(repeated).select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns])
