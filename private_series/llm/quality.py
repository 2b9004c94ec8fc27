"""Quality classifier: a factorisation machine.

The score of a text is  w0 + sum w_i x_i + 1/2 sum_f [ (sum v_if x_i)^2 - sum v_if^2 x_i^2 ]  over
hashed words, structure statistics and metadata, through a logistic link: all pairwise
interactions in time linear in the number of distinct features.

The model is learnt on the driver from a bounded sample of labelled rows (``SAMPLE``, the first in
hash order); everything else, features and scores, covers whole texts of all rows on the
executors.  The model has a fixed size (2**BITS + structure features, times RANK + 1 floats).

Edge cases: a null text counts as empty and gets a score from its structure; labels other than 0
and 1 are ignored; without any label the score is 0.5, with one class the smoothed share of label 1.
Repeated rows get equal scores; extra columns pass through.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from private_series.llm.common import utf8

BITS, RANK, SAMPLE, CACHE = 15, 8, 6000, 300_000
N_STRUCT = 13
_LETTERS_UP = bytes(range(65, 91))
_LETTERS = _LETTERS_UP + bytes(range(97, 123)) + bytes(range(128, 256))
_DIGITS, _BLANK = b"0123456789", b" \t\n\r\x0b\x0c"
_USUAL = b".,;:!?'\"()-"


class Words(dict):
    """Word to hashed index; forgets all when full, so its memory is bounded."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= CACHE:
            self.clear()
        at = zlib.crc32(word) & ((1 << BITS) - 1)
        if len(word) < 64:
            self[word] = at
        return at


def left(text: bytes, drop: bytes) -> int:
    return len(text.translate(None, drop))


def features(text: bytes | None, n_chars: int | None, cache: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Indices and values (unit length) of hashed words, and the structure statistics."""
    text = text or b""
    words, size = text.split(), max(1, len(text))
    if words:
        at, count = np.unique(np.fromiter(map(cache.__getitem__, words), np.int32, len(words)), return_counts=True)
        value = np.sqrt(count / len(words)).astype(np.float32)
    else:
        at, value = np.zeros(0, np.int32), np.zeros(0, np.float32)
    lines = text.split(b"\n")
    n = max(1, len(words))
    body = left(text, _BLANK)
    upper, digits = len(text) - left(text, _LETTERS_UP), len(text) - left(text, _DIGITS)
    odd = left(text, _LETTERS + _DIGITS + _BLANK + _USUAL)
    usual = len(text) - left(text, _USUAL)
    struct = (
        math.log1p(len(words)), math.log1p(n_chars if n_chars is not None and n_chars > 0 else len(text)), body / n, upper / size, digits / size, odd / size, usual / size,
        len(at) / n, len(set(words)) / n, len(set(lines)) / len(lines), len(words) / len(lines), text.count(b"|") / n, text.count(b"!") / n,
    )
    return at, value, np.array(struct, np.float32)


@dataclass(frozen=True)
class FactorisationMachine:
    w0: float
    w: np.ndarray
    v: np.ndarray
    mean: np.ndarray
    scale: np.ndarray

    def joined(self, at, value, struct):
        z = np.clip((struct - self.mean) / self.scale, -4, 4) * 0.5
        return np.concatenate([at, (1 << BITS) + np.arange(N_STRUCT, dtype=np.int32)]), np.concatenate([value, z]).astype(np.float32)

    def raw(self, at, x) -> float:
        v = self.v[at]
        return float(self.w0 + self.w[at] @ x + 0.5 * (((x @ v) ** 2).sum() - ((x * x) @ (v * v)).sum()))

    def score(self, at, value, struct) -> float:
        return 1.0 / (1.0 + math.exp(-min(30.0, max(-30.0, self.raw(*self.joined(at, value, struct))))))


def learn(rows: list[tuple[np.ndarray, np.ndarray, np.ndarray, int]], epochs: int = 6, rate: float = 0.15, shrink: float = 1e-5, seed: int = 7) -> FactorisationMachine:
    """Adaptive-gradient descent on the logistic loss, in a fixed order."""
    rng, dims = np.random.default_rng(seed), (1 << BITS) + N_STRUCT
    structs = np.array([r[2] for r in rows], np.float32).reshape(-1, N_STRUCT)
    mean = structs.mean(0) if len(rows) else np.zeros(N_STRUCT, np.float32)
    scale = np.maximum(structs.std(0), 1e-3) if len(rows) else np.ones(N_STRUCT, np.float32)
    ones = sum(r[3] for r in rows)
    w0 = math.log((ones + 0.5) / (len(rows) - ones + 0.5)) if rows else 0.0
    model = FactorisationMachine(w0, np.zeros(dims, np.float32), rng.normal(0, 0.01, (dims, RANK)).astype(np.float32), mean, scale)
    if not 0 < ones < len(rows):
        return FactorisationMachine(w0, model.w, model.v * 0, mean, scale)
    seen_w, seen_v, b, seen_b = np.full(dims, 1e-3, np.float32), np.full((dims, RANK), 1e-3, np.float32), w0, 1e-3
    ready = [(*model.joined(*r[:3]), r[3]) for r in rows]
    for _ in range(epochs):
        for i in rng.permutation(len(ready)):
            at, x, y = ready[i]
            v = model.v[at]
            total = x @ v
            raw = b + model.w[at] @ x + 0.5 * ((total**2).sum() - ((x * x) @ (v * v)).sum())
            g = 1.0 / (1.0 + math.exp(-min(30.0, max(-30.0, raw)))) - y
            gw = g * x + shrink * model.w[at]
            gv = g * (x[:, None] * total - v * (x * x)[:, None]) + shrink * v
            seen_w[at] += gw * gw
            seen_v[at] += gv * gv
            seen_b += g * g
            model.w[at] -= rate * gw / np.sqrt(seen_w[at])
            model.v[at] -= 0.3 * rate * gv / np.sqrt(seen_v[at])
            b -= rate * g / math.sqrt(seen_b)
    return FactorisationMachine(b, model.w, model.v, mean, scale)


def fit_quality(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> FactorisationMachine:
    """Learn from labels (doc_id, label in 0/1) of documents that are there; at most ``sample`` rows, first in hash order."""
    known = labels.where("label in (0, 1)").join(docs.select("doc_id"), "doc_id", "left_semi")
    chosen = known.select("doc_id", F.col("label").cast("int").alias("label")).orderBy(F.xxhash64("doc_id"), "doc_id", "label").limit(sample)

    def featurise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Words()
        for b in batches:
            out = [(features(t, n, cache), y, d) for t, n, y, d in zip(utf8(b.column("text")), b.column("n_chars").to_pylist(), b.column("label").to_pylist(), b.column("doc_id").to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], t) for k, t in ((2, pa.int64()), (1, pa.int32()))] + [pa.array([x[0][k].tobytes() for x in out], pa.binary()) for k in range(3)], ["doc_id", "label", "at", "value", "struct"])

    rows = (
        docs.select("doc_id", "text", _n_chars(docs))
        .join(F.broadcast(chosen), "doc_id")
        .select("doc_id", "text", "n_chars", "label")
        .mapInArrow(featurise, "doc_id long, label int, at binary, value binary, struct binary")
        .orderBy("doc_id", "label", "at", "value")
        .limit(sample)
        .collect()
    )
    return learn([(np.frombuffer(r.at, np.int32), np.frombuffer(r.value, np.float32), np.frombuffer(r.struct, np.float32), r.label) for r in rows])


def _n_chars(docs: DataFrame) -> F.Column:
    return (F.col("n_chars") if "n_chars" in docs.columns else F.lit(None)).cast("long").alias("n_chars")


def score_quality(docs: DataFrame, model: FactorisationMachine, name: str = "score") -> DataFrame:
    """docs with a score from 0 to 1, computed from text and n_chars alone."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        cache, m = Words(), shipped.value
        for text, n_chars in parts:
            yield pd.Series([m.score(*features(None if t is None else t.encode(), None if n is None or n != n else int(n), cache)) for t, n in zip(text, n_chars, strict=True)], dtype="float64")

    return docs.withColumn(name, score(F.col("text"), _n_chars(docs)))
