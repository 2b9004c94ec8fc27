"""Rounds of pairwise exchanges.

``sql`` rounds are windows over a seeded matching inside fresh hash buckets: the exact twin of the SQL oracle.  ``kernel`` rounds deal
participants to buckets by a fresh hash and hold several random matchings inside each bucket before they are dealt again: one shuffle
for ``rounds_per_shuffle`` rounds.  Neither sorts globally; a task holds one bucket, at most about BUCKET rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from private_series.gossip.opening import SETTLE, Openings, binaries, numbers
from private_series.plans.stored import let_go, stored
from private_series.prng import u01

BUCKET, LEAST_BUCKETS = 200_000, 16


def buckets_for(population: int) -> int:
    """Buckets of a window round."""
    return max(LEAST_BUCKETS, -(-population // BUCKET))


def seed_weight(participants: DataFrame, values=None) -> DataFrame:
    """States of a sum: sigma, weight 1 on the smallest id and 0 elsewhere, exchange count, messages."""
    least = participants.agg(F.min("participant_id")).first()[0]
    sigma = F.lit(1.0) if values is None else values
    return participants.select("participant_id", sigma.cast("double").alias("sigma"), (F.col("participant_id") == F.lit(least)).cast("double").alias("omega"), F.lit(0).alias("n"), F.lit(0).cast("long").alias("msgs"))


def pair_up(states: DataFrame, round_no: int, seed: int, churn: float = 0.0, buckets: int = LEAST_BUCKETS) -> DataFrame:
    """states with pair: null for those that are away or left over."""
    tag = F.concat(F.lit(f"{seed}:{round_no}:"), F.col("participant_id").cast("string"))
    marked = states.withColumn("_h", F.md5(tag)).withColumn("_on", u01(F.lit(f"away:{seed}:{round_no}"), F.col("participant_id")) >= churn)
    bucket = F.when(F.col("_on"), F.pmod(F.conv(F.substring("_h", 14, 8), 16, 10).cast("long"), F.lit(buckets)) if buckets > 1 else F.lit(0).cast("long"))
    marked = marked.withColumn("_b", bucket)
    w = Window.partitionBy("_b")
    half = F.floor((F.row_number().over(w.orderBy("_h", "participant_id")) - 1) / 2)
    paired = F.when(F.col("_b").isNotNull() & (half < F.floor(F.count(F.lit(1)).over(w) / 2)), half)
    return marked.withColumn("pair", paired).drop("_h", "_on")


def _merge(paired: DataFrame, new: dict) -> DataFrame:
    """Replace columns in pairs by expressions over the window of the pair."""
    inside = F.col("pair").isNotNull()
    out = paired
    for name, expr in new.items():
        out = out.withColumn(f"_{name}", F.when(inside, expr).otherwise(F.col(name)))
    return out.select("participant_id", *[F.col(f"_{c}").alias(c) if c in new else F.col(c) for c in paired.columns if c not in ("participant_id", "pair", "_b")])


def sum_round(states: DataFrame, round_no: int, seed: int, churn: float = 0.0, buckets: int = LEAST_BUCKETS) -> DataFrame:
    """Both sides take half of their joint sum and weight."""
    w = Window.partitionBy("_b", "pair")
    return _merge(pair_up(states, round_no, seed, churn, buckets), {"sigma": F.avg("sigma").over(w), "omega": F.avg("omega").over(w), "msgs": F.col("msgs") + 1})


def deferred_round(states: DataFrame, round_no: int, seed: int, churn: float = 0.0, buckets: int = LEAST_BUCKETS) -> DataFrame:
    """No division: the side with fewer exchanges is scaled by a power of two, then sums and weights are added."""
    w = Window.partitionBy("_b", "pair")
    most = F.max("n").over(w)
    paired = pair_up(states, round_no, seed, churn, buckets).withColumn("_lift", F.pow(F.lit(2.0), most - F.col("n")))
    new = {"sigma": F.sum(F.col("sigma") * F.col("_lift")).over(w), "omega": F.sum(F.col("omega") * F.col("_lift")).over(w), "n": most + 1, "msgs": F.col("msgs") + 1}
    return _merge(paired, new).drop("_lift")


def spread_round(states: DataFrame, round_no: int, seed: int, churn: float = 0.0, buckets: int = LEAST_BUCKETS) -> DataFrame:
    """The smallest identifier and its payload win."""
    w = Window.partitionBy("_b", "pair")
    return _merge(pair_up(states, round_no, seed, churn, buckets), {"best": F.min("best").over(w), "msgs": F.col("msgs") + 1})


def open_round(states: DataFrame, round_no: int, seed: int, tau: int, churn: float = 0.0, copy_ahead: bool = True, buckets: int = LEAST_BUCKETS) -> DataFrame:
    """Each side's share is applied to the other's value unless it was; first the more advanced copy may replace the other."""
    w = Window.partitionBy("_b", "pair")
    most = F.max(F.struct(F.size("opened").alias("s"), F.col("opened").alias("o"))).over(w)["o"]
    base = most if copy_ahead else F.col("opened")
    both = F.array_union(base, F.collect_list("share_id").over(w))
    own = F.when(F.size("opened") >= tau, F.col("opened")).otherwise(F.array_sort(F.when(F.size(base) >= tau, base).otherwise(both)))
    return _merge(pair_up(states, round_no, seed, churn, buckets), {"opened": own, "msgs": F.col("msgs") + 1})


def run_rounds(states: DataFrame, step: Callable[[DataFrame, int], DataFrame], rounds: int, keep_every: int = 5) -> DataFrame:
    """Rounds of a step; the state is written every few rounds so that the plan stays short."""
    for r in range(1, rounds + 1):
        states = step(states, r)
        if r % keep_every == 0 and r < rounds:
            states = stored(states, "gossip")
    return states


def draw_views(ids: np.ndarray, size: int, rng: np.random.Generator) -> np.ndarray:
    """A first view for each of the participants: ids of others; -1 marks an empty place."""
    drawn = ids[rng.integers(0, len(ids), (len(ids), size))]
    return cut_views(drawn, ids, size, rng)


def cut_views(known: np.ndarray, own: np.ndarray, size: int, rng: np.random.Generator) -> np.ndarray:
    """Of each row of known ids a random ``size`` different ones, without the participant's own."""
    return pick_known(*once_each(known), own, size, rng)


def once_each(known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows of ids sorted, and which places are empty or repeat the id before."""
    known = np.sort(known, axis=1)
    out = known < 0
    out[:, 1:] |= known[:, 1:] == known[:, :-1]
    return known, out


def pick_known(known: np.ndarray, out: np.ndarray, own: np.ndarray, size: int, rng: np.random.Generator) -> np.ndarray:
    draws, places = draw_places(out | (known == own[:, None]), rng)
    some = np.partition(draws, size - 1, axis=1)[:, :size] if size < known.shape[1] else np.sort(draws, axis=1)
    picked = known.ravel().take((some & places) + (np.arange(len(known)) * known.shape[1])[:, None])
    picked[some >= AWAY] = -1
    return picked


#: Bit of a draw that says that its place is out; such draws are above all others.
AWAY = np.uint32(1 << 31)


def draw_places(out: np.ndarray, rng: np.random.Generator) -> tuple[np.ndarray, np.uint32]:
    """A random number for each place of each row, its last bits the number of the place, and the mask of these bits."""
    bits = max(1, (out.shape[1] - 1).bit_length())
    places = np.uint32((1 << bits) - 1)
    draws = rng.integers(0, 1 << 64, (len(out), -(-out.shape[1] // 2)), np.uint64).view(np.uint32)[:, : out.shape[1]]
    draws = draws & (AWAY - np.uint32(1) & ~places)
    draws |= np.arange(out.shape[1], dtype=np.uint32)
    draws |= out.astype(np.uint32) << np.uint32(31)
    return draws, places


def merge_views(views: np.ndarray, ids: np.ndarray, a: np.ndarray, b: np.ndarray, rng: np.random.Generator, block: int = 4096) -> None:
    """Both sides of each exchange merge the two views and the addresses, and cut them to the size of a view; a block of pairs at a time."""
    for k in range(0, len(a), block):
        x, y = a[k : k + block], b[k : k + block]
        known, out = once_each(np.hstack([views[x], views[y], ids[x][:, None], ids[y][:, None]]))
        for side in (x, y):
            views[side] = pick_known(known, out, ids[side], views.shape[1], rng)


def meet(views: np.ndarray, ids: np.ndarray, on: np.ndarray, rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of participants (sorted ids): each picks one of its view that is here; who picks a taken one stays idle."""
    at = np.minimum(np.searchsorted(ids, views[on]), len(ids) - 1)
    return pick_partners(at, ids[at] == views[on], len(ids), on, rng)


def numbered(views: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """views by number, and the id of each number: participants of the bucket (different ids) first, others after them; -1 stays."""
    coded = pa.array(np.concatenate([ids, views.ravel()])).dictionary_encode()  # numbers in the order of first appearance
    at, names = coded.indices.to_numpy()[len(ids) :].reshape(views.shape), coded.dictionary.to_numpy()
    return np.where(at == np.append(np.flatnonzero(names == -1), -1)[0], np.int32(-1), at), np.append(names, -1)


def pick_partners(at: np.ndarray, here: np.ndarray, n: int, on: np.ndarray, rng: np.random.Generator, block: int = 8192) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of n participants: at has the places of those in the view of each one of ``on``, here whether they stand there."""
    free = np.zeros(n, bool)
    free[on] = True
    a, b = [on[:0]], [on[:0]]
    for k in range(0, len(on), block):
        some = at[k : k + block]
        draws, places = draw_places(~(here[k : k + block] & free.take(some)), rng)
        pick = draws.min(1)
        found = np.flatnonzero(pick < AWAY)
        a.append(on[k + found])
        b.append(some[found, pick[found] & places])
    a, b = np.concatenate(a), np.concatenate(b)
    order = rng.permutation(len(a))
    a, b = a[order], b[order]
    out_a, out_b = [a[:0]], [b[:0]]
    first_a, first_b = np.empty(n, np.int64), np.empty(n, np.int64)
    while len(a):  # a proposal counts if it is the first for both sides among those left
        back = np.arange(len(a))[::-1]  # of proposals for one place the first is written last
        for first, x, y in ((first_a, a, b), (first_b, b, a)):
            first[y] = len(a)
            first[x[::-1]] = back
        first = np.minimum(first_a, first_b)
        good = (first[a] == back[::-1]) & (first[b] == back[::-1])
        out_a.append(a[good])
        out_b.append(b[good])
        free[a[good]] = free[b[good]] = False
        left = free[a] & free[b]
        a, b = a[left], b[left]
    return np.concatenate(out_a), np.concatenate(out_b)


def match(n: int, rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
    """A random matching of n rows."""
    p = rng.permutation(n)
    return p[: n // 2], p[n // 2 : 2 * (n // 2)]


def packed(rows: np.ndarray) -> pa.Array:
    """Rows of 64-bit numbers as binary values: Spark moves and writes them several times faster than lists."""
    offsets = pa.py_buffer(np.arange(len(rows) + 1, dtype=np.int32) * np.int32(8 * rows.shape[1]))
    return pa.Array.from_buffers(pa.binary(), len(rows), [None, offsets, pa.py_buffer(np.ascontiguousarray(rows, np.int64))])


def packed_rows(column: pa.Array, width: int) -> np.ndarray:
    first = int(np.frombuffer(column.buffers()[1], np.int32)[column.offset])
    return np.frombuffer(column.buffers()[2], np.int64, len(column) * width, first).reshape(-1, width)


def unpacked(column: str, width: int) -> Column:
    """The rows that ``packed`` made, as lists."""

    def lists(packs: pa.Array) -> pa.Array:
        offsets = np.arange(len(packs) + 1, dtype=np.int32) * np.int32(width)
        return pa.ListArray.from_arrays(pa.array(offsets), pa.array(packed_rows(packs, width).ravel() if len(packs) else [], pa.int64()))

    lists.__annotations__ = {"packs": pa.Array, "return": pa.Array}
    return F.arrow_udf(lists, "array<long>")(column)


def _sum_kernel(rounds: int, churn: float, seed: int, epoch: int, view: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [b for b in batches if b.num_rows]
        if not parts:
            return
        table = pa.Table.from_batches(parts)
        ids, sigma, omega, msgs = (table.column(c).to_numpy().copy() for c in ("participant_id", "sigma", "omega", "msgs"))
        order = np.argsort(ids)
        ids, sigma, omega, msgs = ids[order], sigma[order], omega[order], msgs[order]
        rng = np.random.default_rng([seed, epoch, int(ids[0]) & (2**62 - 1)])
        if view:
            views = packed_rows(table.column("view").combine_chunks(), view)[order] if "view" in table.column_names else draw_views(ids, view, rng)
            views, named = numbered(views, ids)
            own = np.arange(len(ids), dtype=np.int32)
        for _ in range(rounds):
            on = np.flatnonzero(rng.random(len(ids)) >= churn)
            if view:
                at = views if len(on) == len(ids) else views[on]
                stand = (at >= 0) & (at < len(ids))
                a, b = pick_partners(np.where(stand, at, 0), stand, len(ids), on, rng)
                merge_views(views, own, a, b, rng)
            else:
                a, b = (on[x] for x in match(len(on), rng))
            for x in (sigma, omega):
                x[a] = x[b] = (x[a] + x[b]) / 2
            msgs[a] += 1
            msgs[b] += 1
        held = {"participant_id": pa.array(ids), "sigma": pa.array(sigma), "omega": pa.array(omega), "msgs": pa.array(msgs)}
        if view:
            held["view"] = packed(named[views])
        yield pa.RecordBatch.from_arrays(list(held.values()), list(held))

    return run


#: Deals from which first views are put together where a bucket is not everyone; numbers of such deals begin at FIRST.
DEALS, FIRST = 3, 1_000_000


def first_views(states: DataFrame, view: int, population: int, seed: int) -> DataFrame:
    """States with a view of each participant, a part of it from each of several buckets that it is dealt to.

    Views of one bucket alone would hold none but its participants for ever, as who meets knows nobody else.
    """
    ends = np.linspace(0, view, DEALS + 1).astype(int).tolist()
    schema = "participant_id long, sigma double, omega double, msgs long, view binary"

    def kernel(have: int, more: int):
        def run(table: pa.Table, rng: np.random.Generator) -> dict:
            ids = table.column("participant_id").to_numpy()
            known = ids[rng.integers(0, len(ids), (len(ids), more))]
            if have:
                known = np.hstack([packed_rows(table.column("view").combine_chunks(), have), known])
            return {c: table.column(c) for c in ("participant_id", "sigma", "omega", "msgs")} | {"view": packed(cut_views(known, ids, have + more, rng))}

        return run

    for d, (have, end) in enumerate(zip(ends, ends[1:], strict=False)):
        before, states = states, in_buckets(states, kernel(have, end - have), schema, BUCKET, population, seed, FIRST + d)
        let_go(before) if d else None
    return states


def fast_sum(states: DataFrame, rounds: int, population: int, seed: int = 42, churn: float = 0.0, rounds_per_shuffle: int = 4, view: int = 0, until: float | None = None, exact: float | None = None, epoch: int = 0) -> tuple[DataFrame, int, float]:
    """Gossip sum by bucket kernels: (states, rounds held, largest absolute error of the estimates).

    until: stop as soon as every estimate is within it of ``exact``; else after ``rounds``.
    view: size of the view each participant keeps, 0 for uniform matchings. Views start as draws from the buckets of a few deals, go
    with the states, and are merged and cut after each exchange; a peer dealt to another bucket is absent until they are dealt again.
    epoch: another number for a run that goes on from states, so that draws aren't repeated.
    """
    buckets = max(1, -(-population // BUCKET))
    given, states = states, getattr(states, "_packed", states)  # of a run that goes on
    states = states.select(F.col("participant_id").cast("long"), "sigma", "omega", "msgs", *(["view"] if view and "view" in states.columns else []))
    schema = "participant_id long, sigma double, omega double, msgs long"
    held, error, epoch, begun = 0, float("inf"), 1000 * epoch, view and buckets > 1 and "view" not in states.columns and rounds > 0
    states = first_views(states, view, population, seed) if begun else states
    while held < rounds:
        step = min(rounds_per_shuffle, rounds - held)
        dealt = states.repartition(buckets, F.xxhash64("participant_id", F.lit(seed), F.lit(epoch)))
        before, states = states, stored(dealt.mapInArrow(_sum_kernel(step, churn, seed, epoch, view), schema + ", view binary" * bool(view)), "gossip")
        let_go(before) if held or begun else None
        held, epoch = held + step, epoch + 1
        if until is not None:
            error = absolute_error(states, exact)
            if error <= until:
                break
    if exact is not None and (until is None or not held):
        error = absolute_error(states, exact)
    if view and held:
        kept, states = states, states.withColumn("view", unpacked("view", view))
        states._packed, states._stored_at = kept, kept._stored_at
    return (states if held else given), held, error


def estimates(states: DataFrame) -> DataFrame:
    return states.withColumn("estimate", F.try_divide("sigma", "omega"))


def absolute_error(states: DataFrame, exact: float) -> float:
    """Largest error of the estimates; infinite while a participant has no weight yet."""
    r = states.agg(F.max(F.abs(F.try_divide("sigma", "omega") - F.lit(float(exact)))).alias("e"), F.sum((F.col("omega") <= 0).cast("long")).alias("empty")).first()
    return float("inf") if r["empty"] else float(r["e"])


def mass(states: DataFrame) -> DataFrame:
    """Totals that no round changes."""
    return states.agg(F.sum("sigma").alias("sigma"), F.sum("omega").alias("omega"), F.count(F.lit(1)).alias("participants"))


def _table(batches: Iterator[pa.RecordBatch]) -> pa.Table | None:
    parts = [b for b in batches if b.num_rows]
    return pa.Table.from_batches(parts).sort_by("participant_id") if parts else None


def in_buckets(states: DataFrame, kernel: Callable, schema: str, rows: int, population: int, seed: int, epoch: int) -> DataFrame:
    """kernel(table of one bucket, rng) -> columns by name, on fresh buckets of at most about ``rows`` participants; stored."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _table(batches)
        if table is not None:
            held = kernel(table, np.random.default_rng([seed, epoch, table.column("participant_id")[0].as_py() & (2**62 - 1)]))
            yield pa.RecordBatch.from_arrays([x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x for x in held.values()], list(held))

    dealt = states.repartition(max(1, -(-population // rows)), F.xxhash64("participant_id", F.lit(seed), F.lit(epoch)))
    return stored(dealt.mapInArrow(run, schema), "gossip")


def fast_spread(states: DataFrame, population: int, seed: int = 42, churn: float = 0.0, rounds_per_shuffle: int = 8, most: int = 400, payload: bool = False) -> tuple[DataFrame, int]:
    """Dissemination by bucket kernels until all hold the smallest ``best``: (states, exchanges until the last one got it).

    states: participant_id, best, and with ``payload`` an array of doubles of one length that goes with best.
    got: the round in which a participant got what it holds.
    """
    least = states.agg(F.min("best")).first()[0]
    states = states.select(F.col("participant_id").cast("long"), F.col("best").cast("long"), F.lit(0).alias("got"), F.lit(0).cast("long").alias("msgs"), *(["payload"] if payload else []))
    schema = "participant_id long, best long, got int, msgs long" + ", payload array<double>" * payload

    def kernel(start: int):
        def run(table: pa.Table, rng: np.random.Generator) -> dict:
            best, got, msgs = (table.column(c).to_numpy().copy() for c in ("best", "got", "msgs"))
            load = table.column("payload").combine_chunks().flatten().to_numpy().reshape(len(best), -1).copy() if payload else None
            for r in range(start, start + rounds_per_shuffle):
                on = np.flatnonzero(rng.random(len(best)) >= churn)
                a, b = (on[x] for x in match(len(on), rng))
                low = np.minimum(best[a], best[b])
                if payload:
                    won = np.where(best[a] <= best[b], a, b)
                    load[a] = load[b] = load[won]
                for x in (a, b):
                    got[x] = np.where(low < best[x], r + 1, got[x])
                    best[x] = low
                    msgs[x] += 1
            held = {"participant_id": table.column("participant_id"), "best": pa.array(best), "got": pa.array(got), "msgs": pa.array(msgs)}
            if payload:
                held["payload"] = pa.ListArray.from_arrays(pa.array(np.arange(len(best) + 1, dtype=np.int32) * np.int32(load.shape[1])), pa.array(load.ravel()))
            return held

        return run

    held = 0
    while held < most:
        before, states = states, in_buckets(states, kernel(held), schema, BUCKET, population, seed, held)
        let_go(before) if held else None
        held += rounds_per_shuffle
        r = states.agg(F.max("best").alias("worst"), F.max("got").alias("last")).first()
        if r["worst"] == least:
            return states, r["last"]
    return states, held


def fast_open(states: DataFrame, tau: int, population: int, seed: int = 42, churn: float = 0.0, copy_ahead: bool = True, rounds_per_shuffle: int = 10, most: int = 10_000) -> tuple[DataFrame, float]:
    """Epidemic opening by bucket kernels until all applied tau different shares: (states, mean exchanges a participant needed).

    states: participant_id, share_id.  An exchange counts for a participant while it still lacks shares.
    """
    wide = (states.agg(F.max("share_id")).first()[0] or 0) >= 1 << 31  # such ids take twice the room
    kind, number = ("long", np.int64) if wide else ("int", np.int32)
    begin = states.select(F.col("participant_id").cast("long"), F.col("share_id").cast(kind), F.lit(0).cast("long").alias("stem"), F.lit(b"").alias("tail"), F.lit(0).cast("long").alias("msgs"))
    rows = max(100, min(BUCKET, 20_000_000 // (min(tau, 400) if copy_ahead else tau)))  # sets that are copied have short tails
    step = most if population <= rows else rounds_per_shuffle  # one bucket need not be dealt again

    def kernel(stems: dict[int, np.ndarray]):
        def run(table: pa.Table, rng: np.random.Generator) -> dict:
            share, msgs = table.column("share_id").to_numpy(), table.column("msgs").to_numpy().copy()
            held = Openings(share, table.column("stem").to_numpy(), *numbers(table.column("tail").combine_chunks(), number), stems, tau)
            for r in range(1, step + 1):
                size = held.size
                if (size >= tau).all():
                    break
                on = np.flatnonzero(rng.random(len(share)) >= churn)
                a, b = (on[x] for x in match(len(on), rng))
                busy = (size[a] < tau) | (size[b] < tau)
                a, b = a[busy], b[busy]
                msgs[a] += size[a] < tau
                msgs[b] += size[b] < tau
                held.exchange(a, b, copy_ahead)
                if copy_ahead and (r % SETTLE == 0 or r == step):
                    held.settle()
            stem, tail, names = held.columns()
            more, none = len(names), lambda x, k: pa.concat_arrays([x, pa.nulls(k, x.type)])  # a row a stem after those of participants
            return {
                "participant_id": none(table.column("participant_id").combine_chunks(), more),
                "share_id": none(pa.array(share), more),
                "stem": pa.array(np.append(stem, np.array(names, np.int64))),
                "tail": none(tail, more),
                "msgs": none(pa.array(msgs), more),
                "opened": none(pa.array(held.size.astype(np.int32)), more),
                "holds": pa.concat_arrays([pa.nulls(len(share), pa.binary()), binaries(held.stems, np.array([len(x) for x in held.stems]))]),
            }

        return run

    schema = f"participant_id long, share_id {kind}, stem long, tail binary, msgs long, opened int, holds binary"
    held, stems, states = 0, {}, begin
    while held < most:
        before, states = states, in_buckets(states, kernel(stems), schema, rows, population, seed, held)
        let_go(before) if held else None
        held += step
        kept, states = states, states.where("participant_id is not null").select(*begin.columns)
        states._stored_at = kept._stored_at
        r = kept.agg(F.min("opened").alias("least"), F.avg("msgs").alias("mean")).first()
        stems = {x["stem"]: np.frombuffer(x["holds"], number) for x in kept.where("holds is not null").select("stem", "holds").distinct().collect()}  # a few a bucket
        if r["least"] >= tau:
            break
    opened = states.select("participant_id", "share_id", _whole_sets(stems, number, kind).alias("opened"), "msgs")
    return opened, float(r["mean"])


def _whole_sets(stems: dict[int, np.ndarray], number: type, kind: str) -> Column:
    """Sets of shares as lists, from stem and tail."""

    def lists(stem: pa.Array, tail: pa.Array) -> pa.Array:
        flat, sizes = numbers(tail, number) if len(tail) else (np.empty(0, number), np.empty(0, int))
        parts = np.split(flat, np.cumsum(sizes)[:-1]) if len(tail) else []
        whole = [np.concatenate([stems[s], t]) if s else t for s, t in zip(stem.to_pylist(), parts, strict=True)]
        offsets = np.append(0, np.cumsum([len(x) for x in whole])).astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(whole) if whole else np.empty(0, number)))

    lists.__annotations__ = {"stem": pa.Array, "tail": pa.Array, "return": pa.Array}
    return F.arrow_udf(lists, f"array<{kind}>")("stem", "tail")


def catch_up_round(states: DataFrame, round_no: int, seed: int, churn: float = 0.0, buckets: int = LEAST_BUCKETS) -> DataFrame:
    """Who is behind takes the iteration and the centroids of the newer side (columns iteration, version)."""
    w = Window.partitionBy("_b", "pair")
    newest = F.max(F.struct("iteration", "version")).over(w)
    return _merge(pair_up(states, round_no, seed, churn, buckets), {"iteration": newest["iteration"], "version": newest["version"], "msgs": F.col("msgs") + 1})


def check_agreement(opened: DataFrame, digits: int = 6) -> DataFrame:
    """(cell, low, high, versions): least, greatest and number of different values that participants (participant_id, values) hold."""
    cells = opened.select(F.posexplode("values").alias("cell", "v"))
    return cells.groupBy("cell").agg(F.min("v").alias("low"), F.max("v").alias("high"), F.countDistinct(F.round("v", digits)).alias("versions"))
