"""Exact top-k inner products by the threshold algorithm over sorted lists.

Vectors are dealt to blocks of about BLOCK rows by hash, queries to blocks of about QUERIES.
Each pair of blocks is one group.  In a group every dimension has a list of the block's rows by
component.  For a query the lists are read from the end that its own component favours: one row deep, then twice as
deep each time; every row met is scored in full.  No row unseen at a depth can score above the sum of
query component times list component there, so reading stops when that bound is below the kth best score (below, not equal: ties
go to the smaller id, so rows that may tie are read).

Each query first meets one block, its own by hash; the kth best score there is a floor for all other blocks, where reading
stops as soon as the bound is below the better of the floor and the block's own kth score.  The blocks' best rows then meet by query.
``top_k(..., scored=True)`` tells how many rows were scored for each query: few where some components stand out, nearly all
where many dimensions carry alike, as in isotropic vectors.

The lists of a block are sorted once and serve all its queries.  Memory is bounded by
BLOCK + QUERIES vectors, whatever the number of rows; all rows are searched, none is sampled.

Edge cases: vectors null, or holding null or non-finite components, take no part; vectors match
queries of their own length; equal vectors tie and go by id; an empty table gives no rows; a query with
fewer candidates than k gets all; repeated ids are rows of their own, a query never meets its own id, and a repeated query id gives k rows in all.
Scores beyond a long are clipped to its range.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from private_series.llm.common import store

SCALE, BLOCK, QUERIES = 1024, 4096, 1024
_LONG = (1 << 63) - 1


def quantise(vectors: DataFrame, scale: int = SCALE) -> DataFrame:
    """(vec_id, v): components as floor(scale * x); rows that take no part are left out."""
    x = F.col("embedding")
    good = x.isNotNull() & F.forall(x, lambda c: F.coalesce(F.abs(c.cast("double")) < F.lit(float("inf")), F.lit(False)))
    return vectors.where(good).select("vec_id", F.transform(x, lambda c: F.floor(c.cast("double") * scale)).alias("v"))


def threshold_top(ids: np.ndarray, rows: np.ndarray, order: np.ndarray, query: np.ndarray, own: int | None, k: int, floor: float = -np.inf) -> tuple[np.ndarray, np.ndarray, int, int]:
    """Best k (ids, scores) of one query that are not below floor, the depth at which reading stopped, and the rows scored.

    order[:, j]: rows by component j, smallest first.  Components are whole numbers, as long or, where sums stay exact, as double.
    """
    n, used = len(ids), np.flatnonzero(query)
    if not len(used):
        used = np.zeros(1, np.int64)
    up, down = used[query[used] > 0], used[query[used] <= 0]
    weights = query[np.concatenate([up, down])]
    seen, met_rows, met_scores, depth = np.zeros(n, bool), [], [], 0
    while depth < n:
        upto = min(n, max(1, 2 * depth))
        met = np.concatenate([order[n - upto : n - depth, up].ravel(), order[depth:upto, down].ravel()])
        new = np.unique(met[~seen[met]])
        seen[new] = True
        depth = upto
        if own is not None:
            new = new[ids[new] != own]
        met_rows.append(new)
        met_scores.append(rows[new] @ query)
        scores = np.concatenate(met_scores)
        kth = np.partition(scores, len(scores) - k)[len(scores) - k] if len(scores) >= k else -np.inf
        edge = np.concatenate([rows[order[n - depth, up], up], rows[order[depth - 1, down], down]])
        if edge @ weights < max(kth, floor):
            break
    found, scores = np.concatenate([np.zeros(0, np.int64), *met_rows]), np.concatenate([np.zeros(0, rows.dtype), *met_scores])
    good = np.flatnonzero(scores >= max(kth, floor)) if len(scores) else np.zeros(0, np.int64)
    best = good[np.lexsort((ids[found[good]], -scores[good]))[:k]]
    return ids[found[best]], scores[best].astype(np.int64), depth, len(found)


def _plain_top(ids: np.ndarray, rows: np.ndarray, query: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The same by plain integers, for products beyond a long or vectors without components."""
    scores = [max(-_LONG, min(_LONG, sum(int(a) * int(b) for a, b in zip(r, query, strict=True)))) for r in rows]
    best = sorted((i for i in range(len(ids)) if ids[i] != own), key=lambda i: (-scores[i], ids[i]))[:k]
    return ids[best], np.array([scores[i] for i in best], np.int64)


FOUND = "query_id long, vec_id long, score long, scored long"


def _search(k: int):
    """Each query of a group against each vector of it; vec_id null where nothing is found."""

    def search(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = [pd.DataFrame({c.split()[0]: pd.Series([], dtype="Int64") for c in FOUND.split(", ")})]
        if len(left) and len(right):
            ids = left["vec_id"].to_numpy(np.int64)
            rows, queries = np.stack(left["v"].to_numpy()).astype(np.int64), np.stack(right["query"].to_numpy()).astype(np.int64)
            largest = float(np.abs(rows).max(initial=0)) * float(np.abs(queries).max(initial=0)) * rows.shape[1]
            order = np.argsort(rows, axis=0, kind="stable") if rows.shape[1] and largest < 2.0**62 else None
            if largest < 2.0**52:  # exact in doubles, whose products are faster
                rows, queries = rows.astype(np.float64), queries.astype(np.float64)
            for q, floor, query in zip(right["query_id"], right["floor"], queries, strict=True):
                if order is None:
                    best, score, met = *_plain_top(ids, rows, query, int(q), k), len(ids)
                else:
                    best, score, _, met = threshold_top(ids, rows, order, query, int(q), k, -np.inf if floor is None or floor != floor else float(floor))
                found = pd.DataFrame({"query_id": int(q), "vec_id": best if len(best) else [None], "score": score if len(best) else [None], "scored": 0})
                found.loc[0, "scored"] = met
                out.append(found.astype("Int64"))
        return pd.concat(out)

    return search


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 10, scored: bool = False) -> DataFrame:
    """(query_id, rank, vec_id, score), and with ``scored`` the rows scored for the query.

    vectors and queries: vec_id, v (integer components), both stored or cheap to read again.
    """
    n, m = vectors.count(), queries.count()
    blocks, groups = max(1, -(-n // BLOCK)), max(1, -(-m // QUERIES))
    deal = lambda what, parts, salt: F.pmod(F.xxhash64(what, F.lit(salt)), F.lit(parts)).cast("int")
    every = lambda parts: F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))
    rows = vectors.where("vec_id is not null").select("vec_id", "v", F.size("v").alias("dim"), deal("vec_id", blocks, 1).alias("block"), every(groups).alias("group"))
    asked = queries.where("vec_id is not null").select(F.col("vec_id").alias("query_id"), F.col("v").alias("query"), F.size("v").alias("dim"), deal("vec_id", groups, 2).alias("group"), deal("vec_id", blocks, 3).alias("home"))
    keys = ["dim", "block", "group"]
    meet = lambda some: rows.groupBy(*keys).cogroup(some.groupBy(*keys)).applyInPandas(_search(k), FOUND)
    none = F.lit(None).cast("double").alias("floor")
    best = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    first = store(meet(asked.select("query_id", "query", "dim", "group", F.col("home").alias("block"), none)), "first-blocks")
    if blocks > 1:
        ranked = first.where("vec_id is not null").dropDuplicates(["query_id", "vec_id", "score"]).withColumn("rank", best)
        floors = ranked.where(F.col("rank") == k).select("query_id", F.col("score").cast("double").alias("floor"))
        floors = store(floors, "floors")
        others = asked.join(floors, "query_id", "left").withColumn("block", every(blocks)).where("block <> home")
        first = first.union(meet(others.select("query_id", "query", "dim", "group", "block", "floor")))
    if scored:
        first = first.withColumn("scored", F.sum("scored").over(Window.partitionBy("query_id")))
    ranked = first.where("vec_id is not null").withColumn("rank", best).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score", *(["scored"] if scored else []))
