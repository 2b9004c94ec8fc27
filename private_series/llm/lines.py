"""Line dedup: exact set-similarity join of the lines of all documents.

A line is the set of its words (A to Z lower-cased).  A later line goes if an earlier line of the corpus has a Jaccard
similarity of at least THRESHOLD with it, whether or not that one goes too.  Only blank lines are exempt.  Lines come in
the order of doc_id (null first), a hash of the text, and line number.

1. Rarity.  Words are counted in 2**RARITY_BITS hashed counters over the corpus (shipped as logarithms, one byte each);
   count, ties by hash, orders all words.  Any order gives the same result; a good one makes prefixes rare.  The same reading marks
   the slots, of 2**SLOT_BITS, in which more than one line falls by the sum of its word hashes.
2. Classes.  Lines with the same bytes in lower case, by a 128-bit cryptographic digest, are one class, known by its first place.
   Lines with the same words in other order or spacing are other classes, found and verified like any similar ones.  A line alone
   in its slot is a class as it stands; only the others are dealt by digest.  The more lines, the fewer are alone in one.
3. Leaders.  Classes in groups with the same three least word hashes (any of three such keys) meet the group's first; those that match
   it on their words are closed: they need no further match, so the pairs within a group of near copies are never made.
4. Prefixes.  Similar sets of sizes m <= n share a word among the first m - a + 1 and n - a + 1 of each, where a is the
   overlap they need.  Each class sends its prefix to buckets of words.  Inside a bucket a sorted merge applies the
   length filter, then the prefix, positional and parity-mark filters (the words in which two sets differ change as many bits of a
   128-bit parity mark at most).  A word whose rows exceed HOT is cut into blocks; each pair of blocks is a bucket of its own.
5. Verification on the words themselves, read from the documents again: first of each later class with its closest candidate by
   mark, then of those that found no match with all others.

Sizes and prefixes are those of 64-bit word hashes: a pair could be missed only if two words of one line had equal hashes.

Edge cases: null texts are empty and stay null; blank lines stay; rows that share a doc_id but not a text are documents of their own,
rows that share both are one document and are cleaned alike; null doc_ids come first; extra columns of any
name pass through, but for n_lines and n_removed, which are replaced; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from private_series.llm.common import batches_of, discard, store, utf8

THRESHOLD, RARITY_BITS, CHUNK_BITS, PIECE, LARGE, SALTS = 0.8, 22, 14, 400_000, 8, 8
HOT, BUCKET, BLOCK, RUN, SLOT_BITS, SHORT = 250_000, 500_000, 700_000, 200_000, 27, 64
ID, CLASS = ["doc_id", "copy", "line"], ["d1", "d2"]
#: Chunks of slots in which values may fall more than once.
REPEAT_BITS = 7
_ODD = np.uint64(0x9E3779B97F4A7C15)
#: 1 for the bytes between words, 0 for others.
_GAPS = bytes(c in b" \t\n\v\f\r" for c in range(256))
#: The first k of eight bytes.
_HEADS = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
#: Odd factors that put (already spread) word hashes in an order of their own each.
_FACTORS = np.random.default_rng(23).integers(0, 1 << 64, 9, np.uint64) | np.uint64(1)


def mix(h: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit values."""
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


def word_hashes(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word of lower-cased bytes, and the number of the line it stands in.

    Words are read eight bytes at a time, all words at once; those over SHORT bytes one by one.
    """
    gap = np.frombuffer(b"".join([b"\1", data.translate(_GAPS), b"\1"]), np.uint8)
    edges = np.flatnonzero(gap[1:] != gap[:-1])
    starts, size = edges[::2], edges[1::2] - edges[::2]
    eight = np.ndarray(len(data) + 1, "<u8", data + bytes(8), 0, (1,))
    h = mix((eight[starts] & _HEADS[np.minimum(size, 8)]) + size.astype(np.uint64) * _ODD)
    rest = np.flatnonzero((size > 8) & (size <= SHORT))
    for k in range(8, SHORT, 8):
        h[rest] = mix(h[rest] * _ODD + (eight[starts[rest] + k] & _HEADS[np.minimum(size[rest] - k, 8)]))
        rest = rest[size[rest] > k + 8]
    for k in np.flatnonzero(size > SHORT).tolist():
        h[k] = xxhash.xxh3_64_intdigest(data[starts[k] : starts[k] + size[k]])
    breaks = np.flatnonzero(np.frombuffer(data, np.uint8) == 10)
    words = np.diff(np.searchsorted(starts, breaks), prepend=0, append=len(starts))
    return h, np.repeat(np.arange(len(words)), words)


def copy_key(text: bytes | None) -> int:
    """Tells apart texts under one doc_id: 60 bits of the MD5, as ``copy_column`` in the JVM."""
    return int(hashlib.md5(text or b"").hexdigest()[:15], 16)


def _places_hashed(copy: np.ndarray, line: np.ndarray) -> np.ndarray:
    """64-bit hash of places, by what tells texts apart and the number of a line."""
    return mix(copy.astype(np.int64).view(np.uint64) * _ODD + line.astype(np.uint64))


def copy_column(text: str = "text") -> F.Column:
    return F.conv(F.substring(F.md5(F.coalesce(F.col(text), F.lit(""))), 1, 15), 16, 10).cast("long")


def line_words(line: bytes | None) -> set[bytes]:
    return set((line or b"").lower().split())


def jaccard_at_least(a: bytes | None, b: bytes | None, threshold: float) -> bool:
    x, y = line_words(a), line_words(b)
    common = len(x & y)
    return common > 0 and common >= threshold * (len(x) + len(y) - common) - 1e-9


def prefix_length(n, threshold: float):
    """Words of a set of n among which one is shared with any similar set that is not larger."""
    return n - np.ceil(threshold * n - 1e-9).astype(np.int64) + 1


def overlap(total, threshold: float):
    """Common words that sets of ``total`` words together need."""
    return np.ceil(threshold / (1 + threshold) * total - 1e-9).astype(np.int64)


def word_sums(h: np.ndarray, of: np.ndarray) -> np.ndarray:
    """A hash of each line with a word, in order, of the hashes of its words and their lines: lines that are equal in lower case share it."""
    return mix(np.add.reduceat(h, np.flatnonzero(np.append(True, of[1:] != of[:-1])))) if len(h) else h


# ---- hashed counters and bitmaps -----------------------------------------------------------------------------------


def hashed_counts(df: DataFrame, hashes: Callable[[pa.RecordBatch], Iterator[np.ndarray]], bits: int, needed: Callable[[np.ndarray], np.ndarray]) -> list[np.ndarray]:
    """Occurrences by the low bits of the hashes that each batch of df yields: 2**bits counters, whatever the data.

    Counters come in chunks, in order.  ``needed`` makes of a chunk what its caller needs, where the chunk is summed:
    the counters themselves, some 16 MB, never come to the driver.
    """
    return counts_and_repeats(df, lambda b: ((h, None) for h in hashes(b)), bits, needed)[0]


def counts_and_repeats(df: DataFrame, hashes: Callable[[pa.RecordBatch], Iterator[tuple[np.ndarray, np.ndarray | None]]], bits: int, needed: Callable[[np.ndarray], np.ndarray]) -> tuple[list[np.ndarray], tuple[np.ndarray, int]]:
    """``hashed_counts`` of the first array of each pair, and a bitmap, with its bits, of the slots in which more than one value of the second arrays falls.

    Values fall in slots by their upper SLOT_BITS; the bitmap has 64 slots for each of those that it marks, 2**SLOT_BITS at
    most, and marks a slot where any of those that it stands for is marked.
    """
    width, slot_bits, inside = 1 << min(CHUNK_BITS, bits), SLOT_BITS, SLOT_BITS - REPEAT_BITS
    counters = (1 << bits) // width

    def twice(slots: list[np.ndarray]) -> np.ndarray:
        """Slots in order, each as often as it comes, but twice at most."""
        x = np.sort(np.concatenate(slots))
        return x[np.append(np.ones(min(2, len(x)), bool), x[2:] != x[:-2])]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, held, size = np.zeros(1 << bits, np.int64), [], 0
        for b in batches:
            for h, values in hashes(b):
                np.add.at(table, (h & np.uint64(len(table) - 1)).astype(np.int64), 1)
                if values is not None:
                    held.append((values >> np.uint64(64 - slot_bits)).astype("<u4"))
                    size += len(values)
                    if size >= BLOCK:
                        held = [twice(held)]
                        size = 0
        chunks = table.reshape(-1, width)
        used = [(k, np.flatnonzero(c)) for k, c in enumerate(chunks) if c.any()]
        numbers, at, n = [k for k, _ in used], [i.astype("<u2").tobytes() for _, i in used], [chunks[k][i].astype("<u4" if chunks[k].max() < 1 << 32 else "<i8").tobytes() for k, i in used]
        if held:
            slots = twice(held)
            cuts = np.searchsorted(slots >> inside, np.arange((1 << REPEAT_BITS) + 1))
            for k in np.flatnonzero(np.diff(cuts)).tolist():
                numbers.append(counters + k)
                at.append(slots[cuts[k] : cuts[k + 1]].tobytes())
                n.append(None)
        yield pa.RecordBatch.from_arrays([pa.array(numbers, pa.int32()), pa.array(at, pa.binary()), pa.array(n, pa.binary())], ["chunk", "at", "n"])

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        slots: dict[int, list[np.ndarray]] = {}
        for b in batches:
            for k, at, n in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if k >= counters:
                    slots.setdefault(k, []).append(np.frombuffer(at, "<u4"))
                else:
                    sums.setdefault(k, np.zeros(width, np.int64))[np.frombuffer(at, "<u2")] += np.frombuffer(n, "<u4" if len(n) == 2 * len(at) else "<i8")
        out = {k: needed(x).tobytes() for k, x in sums.items()}
        for k, x in slots.items():
            x = np.sort(np.concatenate(x)) & np.uint32((1 << inside) - 1)
            x = np.unique(x[1:][x[1:] == x[:-1]])
            if len(x) > (1 << inside) // 32:  # as bits then: shorter
                x, some = np.zeros(1 << inside, bool), x
                x[some] = True
                x = np.append(np.packbits(x), np.uint8(0))
            out[k] = x.tobytes()
        yield pa.RecordBatch.from_arrays([pa.array(list(out), pa.int32()), pa.array(list(out.values()), pa.binary())], ["chunk", "n"])

    none = needed(np.zeros(width, np.int64))
    table, repeats, marked = [none] * counters, {}, 0
    parts = df.mapInArrow(count, "chunk int, at binary, n binary")
    for r in parts.repartition("chunk").mapInArrow(total, "chunk int, n binary").collect():
        if r.chunk < counters:
            table[r.chunk] = np.frombuffer(r.n, none.dtype)
        else:
            repeats[r.chunk - counters] = r.n
            marked += len(r.n) // 4 if len(r.n) % 4 == 0 else int(np.bitwise_count(np.frombuffer(r.n, np.uint8)).sum())
    coarse = min(slot_bits, max(16, (64 * max(1, marked) - 1).bit_length()))
    bitmap = np.zeros((1 << REPEAT_BITS, 1 << (coarse - REPEAT_BITS - 3)), np.uint8)
    for k, n in repeats.items():
        slots = np.frombuffer(n, "<u4") if len(n) % 4 == 0 else np.flatnonzero(np.unpackbits(np.frombuffer(n, np.uint8)[:-1]))
        marks = np.zeros(8 * bitmap.shape[1], bool)
        marks[slots >> (slot_bits - coarse)] = True
        bitmap[k] = np.packbits(marks)
    return table, (bitmap.ravel(), coarse)


def slot_bitmap(df: DataFrame, slots: Callable[[pa.RecordBatch, int], np.ndarray], rows: int) -> tuple[np.ndarray, int]:
    """Bitmap of the hash slots in which the values of df fall, and its bits: 64 slots a row, 2**SLOT_BITS at most.

    Beyond that the bitmap lets more through than necessary, never less.
    """
    bits = min(SLOT_BITS, max(16, (64 * max(1, rows) - 1).bit_length()))

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[int, np.ndarray] = {}
        for b in batches:
            slot = slots(b, bits)
            for k in np.unique(slot >> 16).tolist():
                inside = found.setdefault(k, np.zeros(1 << 16, bool))
                inside[slot[slot >> 16 == k] & 0xFFFF] = True
        yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.int32()), pa.array([np.flatnonzero(x).astype("<u2").tobytes() for x in found.values()], pa.binary())], ["chunk", "at"])

    bitmap = np.zeros((1 << (bits - 16), 1 << 13), np.uint8)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for k, at in zip(*(c.to_pylist() for c in b.columns), strict=True):
                sums.setdefault(k, np.zeros(1 << 16, bool))[np.frombuffer(at, "<u2")] = True
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([np.packbits(x).tobytes() for x in sums.values()], pa.binary())], ["chunk", "bits"])

    for r in df.mapInArrow(mark, "chunk int, at binary").repartition("chunk").mapInArrow(merge, "chunk int, bits binary").collect():
        bitmap[r.chunk] = np.frombuffer(r.bits, np.uint8)
    return bitmap.ravel(), bits


def _in_bitmap(bitmap: np.ndarray, slot: np.ndarray) -> np.ndarray:
    return np.flatnonzero(bitmap[slot >> 3] >> (7 - (slot & 7)).astype(np.uint8) & 1)


# ---- lines as sets of words ----------------------------------------------------------------------------------------


def _runs(texts: list[bytes | None]) -> Iterator[tuple[int, int]]:
    """Ranges of texts of bounded length together, but for one long text."""
    first, size = 0, 0
    for k, t in enumerate(texts):
        size += len(t or b"") + 1
        if size >= PIECE or k == len(texts) - 1:
            yield first, k + 1
            first, size = k + 1, 0


def word_statistics(docs: DataFrame) -> tuple[np.ndarray, tuple[np.ndarray, int]]:
    """Logarithm (eighths of a power of two) of the occurrences of words, by the low bits of their hashes; bitmap, with its bits, of the slots of lines that are not alone in theirs."""

    def hashes(b: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        texts = utf8(b.column(0))
        for first, last in _runs(texts):
            h, of = word_hashes(b"\n".join(x or b"" for x in texts[first:last]).lower())
            yield h, word_sums(h, of)

    table, repeats = counts_and_repeats(docs.select("text"), hashes, RARITY_BITS, lambda n: np.minimum(255, 8 * np.log2(1.0 + n)).astype(np.uint8))
    return np.concatenate(table), repeats


def rarity_table(docs: DataFrame) -> np.ndarray:
    """The first of ``word_statistics``."""
    return word_statistics(docs)[0]


def _in_order(line: np.ndarray, rare: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Order by line, rarity, hash: one sort of packed 64-bit keys, or three where lines are too many or packed keys tie."""
    room = 56 - int(line[-1]).bit_length()
    if room >= 24:
        key = line.astype(np.uint64) << np.uint64(8 + room) | rare.astype(np.uint64) << np.uint64(room) | h >> np.uint64(64 - room)
        order = np.argsort(key)
        k, g = key[order], h[order]
        if not ((k[1:] == k[:-1]) & (g[1:] != g[:-1])).any():
            return order
    return np.lexsort((h, rare, line))


SETS = "doc_id long, copy long, line int, d1 long, d2 long, mark long, mark2 long, n int, m1 long, m2 long, m3 long, prefix binary"
KEYS = ["m1", "m2", "m3"]
#: Columns that parquet can't shorten by a dictionary and would try to.
RANDOM = ["copy", "d1", "d2", "mark", "mark2", *KEYS, "prefix"]


def _packed(words: np.ndarray, offsets: np.ndarray) -> pa.Array:
    """A column of 64-bit words, rows cut at offsets, as bytes: cheaper than arrays wherever rows are written, dealt or read."""
    return pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer((8 * offsets).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(words))])


def _unpacked(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The words of a column that ``_packed`` made, and how many each row has."""
    rows = column.to_pylist()
    return np.frombuffer(b"".join(rows), np.uint64), np.fromiter(map(len, rows), np.int64, len(rows)) // 8


def line_sets(docs: DataFrame, rare: np.ndarray, threshold: float, repeats: tuple[np.ndarray, int]) -> DataFrame:
    """A row of SETS for each line with a word: place, digest, parity mark, size, keys of three least hashes each, prefix by rarity; and if it is alone in its slot."""
    shipped = docs.sparkSession.sparkContext.broadcast((rare, *repeats))
    names = [*(c.split()[0] for c in SETS.split(", ")), "alone"]

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        longs = lambda x: pa.array(x.view(np.int64))
        table, bitmap, bits = shipped.value
        for b in batches:
            texts = utf8(b.column(1))
            for first, last in _runs(texts):
                data = b"\n".join(x or b"" for x in texts[first:last]).lower()
                h, of = word_hashes(data)
                if not len(h):
                    continue
                alone = np.ones(of[-1] + 1, bool)
                alone[_in_bitmap(bitmap, (word_sums(h, of) >> np.uint64(64 - bits)).astype(np.int64))] = False
                order = _in_order(of, table[(h & np.uint64(len(table) - 1)).astype(np.int64)], h)
                h, of = h[order], of[order]
                new = np.append(True, (h[1:] != h[:-1]) | (of[1:] != of[:-1]))
                h, of = h[new], of[new]
                starts = np.flatnonzero(np.append(True, of[1:] != of[:-1]))
                n = np.diff(np.append(starts, len(h)))
                spot = (h * _ODD) >> np.uint64(57)
                bit, upper = np.uint64(1) << (spot & np.uint64(63)), spot > 63
                marks = [np.bitwise_xor.reduceat(np.where(half, bit, np.uint64(0)), starts) for half in (~upper, upper)]
                least = []
                for k in range(len(KEYS)):
                    key = np.zeros(len(starts), np.uint64)
                    for j in range(3):
                        key = mix(key + np.minimum.reduceat(h * _FACTORS[3 * k + j], starts))
                    least.append(key)
                take = prefix_length(n, threshold)
                offsets = np.append(0, np.cumsum(take))
                at = np.arange(offsets[-1]) - np.repeat(offsets[:-1], take) + np.repeat(starts, take)
                # from lines of all texts to text and number in it
                used, alone = of[starts], alone[: len(starts)]
                breaks = np.array([(t or b"").count(b"\n") + 1 for t in texts[first:last]])
                base = np.cumsum(breaks) - breaks
                text = np.searchsorted(base, used, side="right") - 1
                copy = np.array([copy_key(t) for t in texts[first:last]], np.int64)
                # a digest where lines may be equal; a line alone in its slot is known by its place
                whole, d = data.split(b"\n"), np.zeros((len(starts), 2), np.int64)
                d[alone, 0] = _places_hashed(copy[text[alone]], (used - base[text])[alone]).view(np.int64)
                d[~alone] = np.frombuffer(b"".join([hashlib.blake2b(whole[k], digest_size=16).digest() for k in used[~alone].tolist()]), "<i8").reshape(-1, 2)
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).take(pa.array(text + first)), pa.array(copy[text]), pa.array((used - base[text]).astype(np.int32)), pa.array(d[:, 0].copy()), pa.array(d[:, 1].copy()), *map(longs, marks), pa.array(n.astype(np.int32)), *map(longs, least), _packed(h[at], offsets), pa.array(alone)], names
                )

    return docs.select("doc_id", "text").mapInArrow(sets, f"{SETS}, alone boolean")


def _side(df: DataFrame, side: str, *keys: str) -> DataFrame:
    return df.select(*keys, *[F.col(c).alias(f"{side}_{c}") for c in df.columns if c not in keys])


def _salted(big: DataFrame, small: DataFrame, keys: list[str], by: list[str], salts: int = SALTS) -> DataFrame:
    """Join of big with small, whose rows are repeated ``salts`` times, so that no key of big lies in one task."""
    salt = F.pmod(F.xxhash64(*by), F.lit(salts)).cast("int")
    return big.withColumn("salt", salt).join(small.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), [*keys, "salt"]).drop("salt")


def _same_place(a: str, b: str) -> F.Column:
    return F.col(f"{a}doc_id").eqNullSafe(F.col(f"{b}doc_id")) & (F.col(f"{a}copy") == F.col(f"{b}copy")) & (F.col(f"{a}line") == F.col(f"{b}line"))


def _earlier(a: str = "a_", b: str = "b_") -> F.Column:
    """Place a comes before place b; a null doc_id first."""
    ad, bd = F.col(f"{a}doc_id"), F.col(f"{b}doc_id")
    within = F.struct(F.col(f"{a}copy").alias("x"), F.col(f"{a}line").alias("y")) < F.struct(F.col(f"{b}copy").alias("x"), F.col(f"{b}line").alias("y"))
    return F.when(ad.eqNullSafe(bd), within).otherwise(ad.isNull() | F.coalesce(ad < bd, F.lit(False)))


PLACES = [f"{s}_{c}" for s in "ab" for c in ID]


def _firsts(t: pa.Table) -> pa.Table:
    """The first place of each class among rows, with the sum of their copies."""
    doc = t.column("doc_id").combine_chunks()
    known = doc.is_valid().to_numpy(zero_copy_only=False)
    column = lambda c: t.column(c).to_numpy()
    d1, d2 = column("d1"), column("d2")
    order = np.lexsort((column("line"), column("copy"), doc.fill_null(0).to_numpy(zero_copy_only=False), known, d2, d1))
    d1, d2 = d1[order], d2[order]
    at = np.flatnonzero(np.append(True, (d1[1:] != d1[:-1]) | (d2[1:] != d2[:-1])))
    copies = np.add.reduceat(column("copies")[order], at)
    return t.drop_columns(["copies"]).take(pa.array(order[at])).append_column("copies", pa.array(copies))


def line_classes(lines: DataFrame) -> DataFrame:
    """A row for each class: its first place with what SETS has of it, and its number of lines.

    Copies are merged inside each task before the shuffle, so a line that fills a third of the corpus is a row for each
    stretch of RUN lines.
    """

    def merge(batches: Iterator[pa.RecordBatch], whole: bool) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b if "copies" in b.schema.names else b.append_column("copies", pa.array(np.ones(len(b), np.int64))))
            size += len(b)
            if size >= RUN and not whole:
                yield from _firsts(pa.Table.from_batches(held)).to_batches()
                held, size = [], 0
        if held:
            yield from _firsts(pa.Table.from_batches(held)).to_batches(max_chunksize=50_000)

    schema = SETS + ", copies long"
    parts, least = lines.count() // RUN, int(lines.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    some = lines.mapInArrow(lambda b: merge(b, False), schema)
    dealt = some.repartition(parts, *CLASS) if parts > least else some.repartition(*[F.col(c) for c in CLASS])
    return dealt.mapInArrow(lambda b: merge(b, True), schema)


# ---- candidates ----------------------------------------------------------------------------------------------------


def _in_groups(classes: DataFrame) -> DataFrame:
    """(place, n, marks, key): a row for each key of a class whose hash slot holds more than LARGE keys.

    A slot may hold several keys, so a few rows too many come; none too few.  Keys are picked where classes are read: nothing is shuffled.
    """
    longs = lambda c: c.to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
    large = LARGE
    crowded = hashed_counts(classes.select(*KEYS), lambda b: map(longs, b.columns), RARITY_BITS, lambda n: np.packbits(n > large))
    shipped = classes.sparkSession.sparkContext.broadcast(np.concatenate(crowded))
    kept = [*ID, "n", "mark", "mark2"]

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(len(KEYS)):
                key = b.column(len(kept) + k)
                at = pa.array(_in_bitmap(shipped.value, (longs(key) & np.uint64((1 << RARITY_BITS) - 1)).astype(np.int64)))
                yield pa.RecordBatch.from_arrays([*(b.column(c).take(at) for c in range(len(kept))), key.take(at)], [*kept, "key"])

    return classes.select(*kept, *KEYS).mapInArrow(pick, "doc_id long, copy long, line int, n int, mark long, mark2 long, key long")


def leader_pairs(classes: DataFrame, threshold: float) -> DataFrame:
    """(a place, b place) of classes in large groups with the first class of their group, if the filters allow."""
    keyed = store(_in_groups(classes), "line-groups")
    first = F.min(F.struct(*ID, "n", "mark", "mark2")).alias("a")
    leaders = keyed.groupBy("key").agg(first, F.count(F.lit(1)).alias("c")).where(F.col("c") > LARGE).select("key", *[F.col(f"a.{c}").alias(f"a_{c}") for c in (*ID, "n", "mark", "mark2")])
    total = F.col("a_n") + F.col("b_n")
    spare = total - 2 * F.ceil(F.lit(threshold / (1 + threshold)) * total - 1e-9)
    close = (F.least("a_n", "b_n") >= F.greatest("a_n", "b_n") * F.lit(threshold) - 1e-9) & (F.expr("bit_count(a_mark ^ b_mark) + bit_count(a_mark2 ^ b_mark2)") <= spare)
    return _salted(_side(keyed, "b", "key"), leaders, ["key"], ["b_copy", "b_line"]).where(close & _earlier()).select(*PLACES).distinct()


#: Columns of prefix rows.
ROWS = {"word": "<u8", "d1": "<i8", "mark": "<u8", "mark2": "<u8", "n": "<u4", "at": "<u4", "flag": "u1"}
_FIELDS = list(ROWS)


def _rows(x: dict[str, np.ndarray], at: np.ndarray) -> dict[str, np.ndarray]:
    """Rows of a table of columns."""
    return {f: c[at] for f, c in x.items()}


def _send(classes: DataFrame, buckets: int, hot: dict[int, int], bits: int) -> DataFrame:
    """(bucket, one binary column for each field of ROWS): prefix rows by bucket of their word.

    hot: number of blocks of the words in hot slots.  flag: bit 0 open; bits 1 and 2 the side in a pair of blocks.
    """
    shipped = classes.sparkSession.sparkContext.broadcast(hot)

    def packed(rows: list[dict[str, np.ndarray]]) -> pa.RecordBatch:
        x = {f: np.concatenate([np.zeros(0, kind), *(r[f] for r in rows)]) for f, kind in ROWS.items()}
        spread = mix(x["word"])
        order = np.argsort(spread)  # buckets are ranges of it, so rows come by bucket and word
        x, bucket = _rows(x, order), ((spread[order] >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).astype(np.int64)
        cuts = np.append(np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1])[: len(bucket)]), len(bucket))
        blobs = [pa.array([x[f][i:j].tobytes() for i, j in zip(cuts[:-1], cuts[1:], strict=True)], pa.binary()) for f in _FIELDS]
        return pa.RecordBatch.from_arrays([pa.array(bucket[cuts[:-1]].astype(np.int32)), *blobs], ["bucket", *_FIELDS])

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        slots = np.array(sorted(shipped.value), np.int64)
        parts = np.array([shipped.value[s] for s in slots.tolist()], np.int64)
        held, size = [], 0
        for b in batches:
            words, count = _unpacked(b.column(4))
            row = np.repeat(np.arange(len(b)), count)
            x = {"word": words, "at": (np.arange(len(words)) - np.repeat(np.cumsum(count) - count, count)).astype("<u4")}
            for name, k in (("d1", 0), ("mark", 1), ("n", 2), ("flag", 3), ("mark2", 5)):
                column = b.column(k).to_numpy(zero_copy_only=False)
                x[name] = (column.view(np.uint64) if "mark" in name else column.astype(ROWS[name]))[row]
            if len(slots):
                slot = (x["word"] & np.uint64((1 << bits) - 1)).astype(np.int64)
                at = np.minimum(np.searchsorted(slots, slot), len(slots) - 1)
                is_hot = slots[at] == slot
                cut, n = _rows(x, is_hot), parts[at[is_hot]]
                x = _rows(x, ~is_hot)
                own = (mix(cut["d1"].view(np.uint64) ^ cut["mark"]) % n.astype(np.uint64)).astype(np.int64)
                again = np.repeat(np.arange(len(n)), n)
                other = np.arange(len(again)) - np.repeat(np.cumsum(n) - n, n)
                mine, cut = own[again], _rows(cut, again)
                pair = (np.minimum(mine, other) << 20 | np.maximum(mine, other)).astype(np.uint64)
                cut["word"] = mix(cut["word"] ^ mix(pair + _ODD))
                cut["flag"] |= (np.where(mine == other, 0, np.where(mine < other, 1, 2)) << 1).astype(np.uint8)
                held.append(cut)
                size += len(again)
            held.append(x)
            size += len(x["word"])
            if size >= BLOCK:
                yield packed(held)
                held, size = [], 0
        yield packed(held)

    return classes.select("d1", "mark", "n", "open", "prefix", "mark2").mapInArrow(send, "bucket int, " + ", ".join(f"{f} binary" for f in _FIELDS))


def _ranges(counts: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, number within the row) of all pairs that rows have counts of, in blocks of bounded size."""
    ends = np.cumsum(counts)
    for first in range(0, int(ends[-1]) if len(ends) else 0, BLOCK):
        at = np.arange(first, min(first + BLOCK, int(ends[-1])))
        row = np.searchsorted(ends, at, side="right")
        yield row, at - (ends[row] - counts[row])


def merge_rows(x: dict[str, np.ndarray], threshold: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Row numbers (shorter, longer) of the pairs in sorted rows of one or more words that pass all filters."""
    n, at, open_ = x["n"].astype(np.int64), x["at"].astype(np.int64), (x["flag"] & 1).astype(bool)
    side = x["flag"] >> 1
    word = np.cumsum(np.append(0, (x["word"][1:] != x["word"][:-1]).astype(np.int64)))[: len(n)]
    unit = int(n.max()) + 2
    short = at <= n - overlap(2 * n, threshold)
    # a closed class is met by open ones alone
    for longer, shorter in ((np.flatnonzero(open_), np.flatnonzero(short)), (np.flatnonzero(~open_), np.flatnonzero(short & open_))):
        key = word[shorter] * unit + n[shorter]
        low = np.searchsorted(key, word[longer] * unit + np.ceil(threshold * n[longer] - 1e-9).astype(np.int64))
        high = np.searchsorted(key, word[longer] * unit + n[longer], side="right")
        for row, k in _ranges(high - low):
            b, a = longer[row], shorter[low[row] + k]
            need = overlap(n[a] + n[b], threshold)
            good = (at[a] <= n[a] - need) & (at[b] <= n[b] - need) & (np.minimum(n[a] - at[a], n[b] - at[b]) + np.minimum(at[a], at[b]) >= need)
            a, b, need = a[good], b[good], need[good]
            apart = np.bitwise_count(x["mark"][a] ^ x["mark"][b]).astype(np.int64) + np.bitwise_count(x["mark2"][a] ^ x["mark2"][b])
            good = apart <= n[a] + n[b] - 2 * need
            good &= (x["d1"][a] != x["d1"][b]) | (x["mark"][a] != x["mark"][b])
            good &= (side[a] == 0) | (side[a] != side[b])
            yield a[good], b[good]


def _by_word(word: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Order in which equal words stand together, by n: one sort of packed 64-bit keys, or two where n is too large or keys of words tie."""
    if len(n) and int(n.max()) < 1 << 20:
        order = np.argsort(word >> np.uint64(20) << np.uint64(20) | n.astype(np.uint64))
        w = word[order]
        if not ((w[1:] >> np.uint64(20) == w[:-1] >> np.uint64(20)) & (w[1:] != w[:-1])).any():
            return order
    return np.lexsort((n, word))


def prefix_pairs(classes: DataFrame, closed: DataFrame, threshold: float) -> DataFrame:
    """(a_d1, a_mark, b_d1, b_mark) of classes that share a prefix word and pass the filters, at least one of them not closed."""
    spark = classes.sparkSession
    most = HOT
    # of each chunk its sum, and (number, count) of the slots that may be hot
    crowded = hashed_counts(classes.select("prefix"), lambda b: iter([_unpacked(b.column(0))[0]]), RARITY_BITS, lambda n: np.append(n.sum(), np.stack([(at := np.flatnonzero(n > most)), n[at]], axis=1).ravel()).astype(np.int64))
    total = sum(int(x[0]) for x in crowded)
    width = (1 << RARITY_BITS) // len(crowded)
    slots = {chunk * width + int(at): int(n) for chunk, x in enumerate(crowded) for at, n in x[1:].reshape(-1, 2)}
    hot = {at: -(-n // most) for at, n in slots.items() if n > most + 4 * (total >> RARITY_BITS)}
    buckets = max(1, total // BUCKET)
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    marked = classes.join(_side(closed, "g").withColumn("closed", F.lit(True)), _same_place("", "g_"), "left").withColumn("open", F.col("closed").isNull())
    sent = _send(marked, max(buckets, 4 * least), hot, RARITY_BITS)
    sent = sent.repartition(buckets, "bucket") if buckets > least else sent.repartition("bucket")
    schema = "a_d1 long, a_mark long, b_d1 long, b_mark long"

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [[] for _ in _FIELDS]
        for b in batches:
            for k, name in enumerate(_FIELDS):
                held[k] += [np.frombuffer(v, ROWS[name]) for v in b.column(k + 1).to_pylist()]
        if not held[0]:
            return
        x = {}
        for name in _FIELDS:
            x[name] = np.concatenate(held.pop(0))
        order = _by_word(x["word"], x["n"])
        for name in _FIELDS:
            x[name] = x[name][order]
        for a, b in merge_rows(x, threshold):
            both = [x["d1"][a], x["mark"][a].view(np.int64), x["d1"][b], x["mark"][b].view(np.int64)]
            order = np.lexsort(both)
            both = [c[order] for c in both]
            new = np.append(True, np.any([c[1:] != c[:-1] for c in both], axis=0))[: len(a)]
            yield pa.RecordBatch.from_arrays([pa.array(c[new]) for c in both], ["a_d1", "a_mark", "b_d1", "b_mark"])

    return sent.mapInArrow(join, schema).distinct()


# ---- verification --------------------------------------------------------------------------------------------------


def _place_slot(copy: np.ndarray, line: np.ndarray, bits: int) -> np.ndarray:
    return (_places_hashed(copy, line) >> np.uint64(64 - bits)).astype(np.int64)


def lines_at(docs: DataFrame, places: DataFrame) -> DataFrame:
    """(doc_id, copy, line, text) of lines whose place is among the stored places, and a few more by hash.

    Lines are picked where documents are read: whole texts are not shuffled.
    """
    values = lambda b, k: b.column(k).to_numpy(zero_copy_only=False)
    bitmap, bits = slot_bitmap(places.select("copy", "line"), lambda b, bits: _place_slot(values(b, 0), values(b, 1), bits), places.count())
    shipped = docs.sparkSession.sparkContext.broadcast(bitmap)

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = utf8(b.column(1))
            n = np.array([(t or b"").count(b"\n") + 1 for t in texts], np.int64)
            doc = np.repeat(np.arange(len(n)), n)
            line = np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)
            copy = np.array([copy_key(t) for t in texts], np.int64)
            hit = _in_bitmap(shipped.value, _place_slot(copy[doc], line, bits))
            out, parts, last = [], [], -1
            for d, k in zip(doc[hit].tolist(), line[hit].tolist(), strict=True):
                if d != last:
                    parts, last = (texts[d] or b"").split(b"\n"), d
                out.append(parts[k])
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(doc[hit])), pa.array(copy[doc[hit]]), pa.array(line[hit].astype(np.int32)), pa.array(out, pa.binary()).cast(pa.string())], [*ID, "text"])

    return docs.select("doc_id", "text").mapInArrow(pick, "doc_id long, copy long, line int, text string")


def _places(pairs: DataFrame) -> DataFrame:
    return pairs.select(*[F.col(f"a_{c}").alias(c) for c in ID]).union(pairs.select(*[F.col(f"b_{c}").alias(c) for c in ID])).distinct()


def line_texts(docs: DataFrame, pairs: DataFrame) -> DataFrame:
    """(doc_id, copy, line, text) of the lines of the (stored) pairs, read from the documents again; stored."""
    wanted = store(_places(pairs), "line-places")
    return store(lines_at(docs, wanted).join(_side(wanted, "w"), _same_place("", "w_"), "left_semi").dropDuplicates(ID), "line-texts")


def verified(pairs: DataFrame, texts: DataFrame, threshold: float, salts: int) -> DataFrame:
    """Later places of the (stored) pairs whose words are similar enough.

    salts: copies of each earlier text, so that the pairs of one earlier line are spread over as many tasks.
    """
    later = pairs.join(_side(texts, "bw"), _same_place("b_", "bw_")).select(*PLACES, "bw_text")
    salt = F.pmod(F.xxhash64("b_copy", "b_line"), F.lit(salts)).cast("int")
    earlier = _side(texts, "aw").withColumn("aw_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    both = later.withColumn("salt", salt).join(earlier, _same_place("a_", "aw_") & (F.col("salt") == F.col("aw_salt")))

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            good = [k for k, (x, y) in enumerate(zip(utf8(b.column(3)), utf8(b.column(4)), strict=True)) if jaccard_at_least(x, y, threshold)]
            yield pa.RecordBatch.from_arrays([b.column(k).take(pa.array(good, pa.int64())) for k in range(3)], ID)

    return both.select(*[F.col(f"b_{c}").alias(c) for c in ID], "aw_text", "bw_text").mapInArrow(verify, "doc_id long, copy long, line int").distinct()


# ---- the operator --------------------------------------------------------------------------------------------------


def removed_lines(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, copy, lines): numbers (from 0) of the lines that go, for documents that lose any."""
    with batches_of(docs.sparkSession, 1000):  # whole texts
        rare, repeats = word_statistics(docs)
        lines = store(line_sets(docs, rare, threshold, repeats), "lines", RANDOM)
    others = lines.where(~F.col("alone")).drop("alone")
    merged = store(line_classes(others), "line-classes", RANDOM)
    classes = lines.where("alone").drop("alone").union(merged.drop("copies"))

    # of a class, all places but the first go, and the first too if an earlier class matches
    copied = merged.where("copies > 1").select(*CLASS, *[F.col(c).alias(f"f_{c}") for c in ID])
    later = store(_salted(others.select(*ID, *CLASS), copied, CLASS, ["copy", "line"], 4).where(~_same_place("", "f_")).select(*ID).distinct(), "line-copies")

    led = store(leader_pairs(classes, threshold), "line-leaders")
    by_leader = store(verified(led, line_texts(docs, led), threshold, SALTS), "line-matches")
    found = store(prefix_pairs(classes, by_leader, threshold), "line-candidates")

    # from classes to their places, in order; the later one is a class that is still open
    places = classes.select("d1", "mark", *ID)
    placed = found.join(_side(places, "a"), ["a_d1", "a_mark"]).join(_side(places, "b"), ["b_d1", "b_mark"])
    swap = _earlier()
    ordered = placed.select(*[F.when(swap, F.col(f"a_{c}")).otherwise(F.col(f"b_{c}")).alias(f"a_{c}") for c in ID], *[F.when(swap, F.col(f"b_{c}")).otherwise(F.col(f"a_{c}")).alias(f"b_{c}") for c in ID], F.expr("bit_count(a_mark ^ b_mark)").alias("apart"))
    still = ordered.join(_side(by_leader, "g"), _same_place("b_", "g_"), "left_anti")
    pairs = store(still.groupBy(*PLACES).agg(F.min("apart").alias("apart")), "line-pairs")
    discard(lines)
    discard(merged)
    discard(found)
    b_place = [f"b_{c}" for c in ID]
    closest = pairs.groupBy(*b_place).agg(F.min(F.struct("apart", *[f"a_{c}" for c in ID])).alias("a")).select(*[F.col(f"a.a_{c}").alias(f"a_{c}") for c in ID], *b_place)
    texts = line_texts(docs, pairs)  # of all candidates, so that documents are read for them once
    by_closest = store(verified(store(closest, "line-closest"), texts, threshold, 4), "line-matches")
    left = pairs.join(_side(by_closest, "g"), _same_place("b_", "g_"), "left_anti").select(*PLACES)
    further = store(left.exceptAll(closest.select(*PLACES)), "line-others")
    left_texts = store(texts.join(_side(_places(further), "w"), _same_place("", "w_"), "left_semi"), "line-texts")
    gone = by_leader.union(by_closest).union(verified(further, left_texts, threshold, 4))
    return gone.union(later).groupBy("doc_id", "copy").agg(F.sort_array(F.collect_set("line")).alias("lines"))


def _flags(gone: DataFrame) -> DataFrame:
    """The numbers of lines as flags by position, so that a line is looked up in constant time."""

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for numbers in b.column(2):
                at = numbers.values.to_numpy()
                rows.append(np.zeros(int(at.max()) + 1, bool))
                rows[-1][at] = True
            offsets = np.append(0, np.cumsum([len(x) for x in rows])).astype(np.int32)
            flags = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(rows) if rows else np.zeros(0, bool)))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), flags, pa.array([int(x.sum()) for x in rows], pa.int32())], ["g_doc_id", "g_copy", "flags", "gone"])

    return gone.mapInArrow(mark, "g_doc_id long, g_copy long, flags array<boolean>, gone int")


def dedup_lines(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs with text cut to the lines that stay, and n_lines and n_removed."""
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), "doc_id", "text", copy_column().alias("copy"))
    joined = whole.join(_flags(removed_lines(docs, threshold)).hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("g_doc_id")) & (F.col("copy") == F.col("g_copy")), "left")
    left = F.filter(F.split("text", "\n", -1), lambda x, i: ~F.coalesce(F.get("flags", i), F.lit(False)))
    text = F.when(F.col("flags").isNull(), F.col("text")).otherwise(F.array_join(left, "\n"))
    n = F.when(F.col("text").isNull(), 0).otherwise(F.octet_length("text") - F.octet_length(F.replace("text", F.lit("\n"))) + 1).cast("int")
    others = [text.alias("text") if c == "text" else F.col(f"row.`{c}`").alias(c) for c in docs.columns if c not in ("n_lines", "n_removed")]
    return joined.select(*others, n.alias("n_lines"), F.coalesce("gone", F.lit(0)).alias("n_removed"))
