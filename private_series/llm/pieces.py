"""SentencePiece encoding and decoding by a streaming Viterbi search.

Encoding takes the segmentation of highest total piece score (ties: as the public library's unigram
search, the longest last piece first).  After every 2 x ``longest`` characters the best paths of all boundaries that the next pieces can
start from or end in (no more than the longest piece has characters) are followed back; the ids up to the boundary in which they all
meet are committed and their window is dropped.  Paths that don't meet (a run of one letter falls into pairs in two ways) are kept until
they do, and followed back each time the window has doubled, so the work stays linear.

The search has no memory at a boundary that no piece spans, so the ids it committed between two such boundaries can be recalled
when the same characters come again: texts are cut at boundaries that no piece of the vocabulary can span (in front of blank
marks, and of signs that follow something else), and what the search commits for a stretch is kept in two generations of
bounded size.  Every id comes from the search; ``searched`` and ``recalled`` count them.

Characters without a piece become byte pieces.  A blank mark that stands in the text itself becomes bytes too, so decoding always
gives the text back.  The pieces and scores are those of the model file, whatever it was trained for: ids are the library's for a unigram
model, and for a merge model those of the library's unigram search over the same pieces, not its merges.

Edge cases: null and empty texts have no ids (null stays null when decoded); very long words stream; extra columns pass through;
repeated rows are equal; control ids decode to nothing; an empty table gives no rows.
"""

from __future__ import annotations

import re
from array import array
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType

MARK, UNKNOWN_PENALTY, CACHE, LONGEST_KEPT, PART, WINDOW = "▁", 10.0, 350_000, 48, 1_000_000, 256
_LOW = float("-inf")


@dataclass
class Vocabulary:
    """Pieces of a SentencePiece model: scores of the searchable ones, ids of the 256 bytes, text of each id."""

    ids: dict[str, tuple[int, float]]
    byte_ids: list[int]
    surface: list[bytes]
    prefix: bool = True
    longest: int = field(init=False)
    unknown: float = field(init=False)
    by_word: bool = field(init=False)
    nodes: dict[str, tuple[int, float] | None] = field(init=False)
    signs: str = field(init=False)

    def __post_init__(self) -> None:
        self.longest = max(map(len, self.ids), default=1)
        self.unknown = min((s for _, s in self.ids.values()), default=0.0) - UNKNOWN_PENALTY
        self.by_word = not any(MARK in p.lstrip(MARK) for p in self.ids)
        self.nodes = {p[:k]: None for p in self.ids for k in range(1, len(p) + 1)} | self.ids
        # signs: characters that no piece holds right after any other character but a blank mark; all paths meet in
        # front of a sign that follows something else
        pairs = {(a, b) for p in self.ids for a, b in zip(p, p[1:], strict=False) if a != MARK}
        signs = {c for c in map(chr, range(128)) if not c.isalnum()}
        while bound := {b for a, b in pairs if b in signs and a not in signs}:
            signs -= bound
        self.signs = "".join(sorted(signs))


def load_vocabulary(path: str) -> Vocabulary:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    ids, byte_ids, surface = {}, [0] * 256, []
    for k in range(sp.get_piece_size()):
        piece = sp.id_to_piece(k)
        if sp.is_byte(k):
            byte_ids[int(piece[3:5], 16)] = k
            surface.append(bytes([int(piece[3:5], 16)]))
        elif sp.is_control(k) or sp.is_unknown(k) or sp.is_unused(k):
            surface.append(b"")
        else:
            ids[piece] = (k, sp.get_score(k))
            surface.append(piece.replace(MARK, " ").encode())
    return Vocabulary(ids, byte_ids, surface)


class StreamingViterbi:
    """Feed characters in parts of any length; committed ids gather in ``out``.

    ``text`` begins at the last commit.  ``score``, ``prev`` and ``piece`` belong to its boundaries: best total, where the last piece
    of the best path begins, and its id (-1: the bytes of one character).  ``at`` is the next boundary to search from.
    """

    def __init__(self, vocabulary: Vocabulary):
        self.voc, self.out = vocabulary, []
        self.largest_window = self.commits = 0
        self._begin()

    def _begin(self) -> None:
        self.text, self.at, self.patience = "", 0, 2 * self.voc.longest
        self.score, self.prev, self.piece = [0.0], [0], [0]

    def feed(self, part: str, last: bool = False) -> list[int]:
        """last: nothing follows, so all is committed; returns ``out``."""
        for k in range(0, len(part), WINDOW):
            self._search(part[k : k + WINDOW], last and k + WINDOW >= len(part))
        if last:
            if self.text:
                self._search("", True)
            self._begin()
        return self.out

    def _search(self, part: str, last: bool) -> None:
        text = self.text = self.text + part
        score, prev, piece, n = self.score, self.prev, self.piece, len(self.text)
        score += [_LOW] * len(part)
        prev += [0] * len(part)
        piece += [0] * len(part)
        node, unknown = self.voc.nodes.get, self.voc.unknown
        start, stop = self.at, n if last else n - self.voc.longest + 1  # the longest piece from a start must be at hand
        while start < stop:
            if start >= self.patience and (cut := self._meet(start)):
                start, stop, n, text = start - cut, stop - cut, n - cut, self.text
                score, prev, piece = self.score, self.prev, self.piece
            base, end = score[start], start + 1
            hit = node(text[start], 0)
            if not hit and base + unknown > score[end]:  # a character without a piece of its own can stand as bytes
                score[end], prev[end], piece[end] = base + unknown, start, -1
            while hit != 0:
                if hit:
                    total = base + hit[1]
                    if total > score[end]:
                        score[end], prev[end], piece[end] = total, start, hit[0]
                if end == n:
                    break
                end += 1
                hit = node(text[start:end], 0)
            start += 1
        self.at = max(0, start)
        if last:
            self._emit(n)
            self._begin()

    def _meet(self, at: int) -> int:
        """Commit up to the boundary in which the best paths of all boundaries within reach meet; that boundary (0: none)."""
        self.largest_window = max(self.largest_window, at)
        live = {k for k in range(at, min(len(self.score), at + self.voc.longest + 1)) if self.score[k] > _LOW}
        while len(live) > 1:
            far = max(live)
            live.remove(far)
            live.add(self.prev[far])
        (meet,) = live
        if not meet:  # look again when the stretch has doubled: following back stays linear in all
            self.patience = 2 * at
            return 0
        self._emit(meet)
        base = self.score[meet]
        self.text, self.piece = self.text[meet:], self.piece[meet:]
        self.score, self.prev = [x - base for x in self.score[meet:]], [x - meet for x in self.prev[meet:]]
        self.patience = at - meet + 2 * self.voc.longest
        return meet

    def _emit(self, end: int) -> None:
        found = []
        while end:
            first = self.prev[end]
            if self.piece[end] < 0:
                found += [self.voc.byte_ids[x] for x in reversed(self.text[first].encode())]
            else:
                found.append(self.piece[end])
            end = first
        self.out += reversed(found)
        self.commits += 1


class Encoder:
    """Text to ids (little-endian 32-bit)."""

    def __init__(self, vocabulary: Vocabulary):
        self.voc, self.stream = vocabulary, StreamingViterbi(vocabulary)
        self.young, self.old = {}, {}
        self.searched = self.recalled = 0
        self.mark = np.array([vocabulary.byte_ids[x] for x in MARK.encode()], "<i4").tobytes()
        signs = "".join(map(re.escape, vocabulary.signs))
        word = f"[^{MARK}{signs}]+"
        self.stretch = re.compile(f"{MARK}*[{signs}]*{word}|{MARK}*[{signs}]+|{MARK}+")

    def search(self, stretch: str) -> bytes:
        """What the search commits for a whole stretch."""
        self.stream.out = []
        found = self.stream.feed(stretch, last=True)
        self.searched += len(found)
        return array("i", found).tobytes()

    def _ids(self, stretch: str) -> bytes:
        found = self.old.get(stretch)
        if found is None:
            found = self.search(stretch)
        else:
            self.recalled += len(found) // 4
        if len(stretch) <= LONGEST_KEPT:
            if len(self.young) >= CACHE:
                self.young, self.old = {}, self.young
            self.young[stretch] = found
        return found

    def encode(self, text: str) -> bytes:
        if not text:
            return b""
        parts = [p.replace(" ", MARK) for p in text.split(MARK)]
        parts[0] = MARK * self.voc.prefix + parts[0]
        if not self.voc.by_word:
            return self.mark.join(map(self.search, parts))
        return self.mark.join(b"".join([self.young.get(x) or self._ids(x) for x in self.stretch.findall(p)]) for p in parts)


def decode_ids(ids, vocabulary: Vocabulary) -> str:
    text = b"".join(map(vocabulary.surface.__getitem__, ids)).decode("utf-8", "replace")
    return text[1:] if vocabulary.prefix and text.startswith(" ") else text


_encoders: dict[str, Encoder] = {}  # of this worker process


def _parts(sizes: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of rows of about PART characters."""
    start, total = 0, 0
    for k, n in enumerate(sizes.tolist()):
        total += n
        if total >= PART or k == len(sizes) - 1:
            yield start, k + 1
            start, total = k + 1, 0


def _with_column(docs: DataFrame, name: str, kind: str, add) -> DataFrame:
    """docs with a column made from each Arrow batch; batches are cut small, for the new column may be large."""
    kept = [c for c in docs.columns if c != name]
    schema = StructType([docs.schema[c] for c in kept] + [StructField(name, kind)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for part, column in add(b):
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in kept), column], [*kept, name])

    return docs.mapInArrow(run, schema)


def encode_pieces(docs: DataFrame, path: str, text: str = "text", name: str = "ids") -> DataFrame:
    """docs with the ids of each text as an array of int."""
    shipped = docs.sparkSession.sparkContext.broadcast(load_vocabulary(path))

    def add(b: pa.RecordBatch):
        if path not in _encoders:
            _encoders.clear()
            _encoders[path] = Encoder(shipped.value)
        encode, texts = _encoders[path].encode, b.column(text)
        for start, end in _parts(np.array([len(t or "") for t in texts.to_pylist()], np.int64)):
            found = [encode(t or "") for t in texts.slice(start, end - start).to_pylist()]
            offsets = np.append(0, np.cumsum([len(x) // 4 for x in found])).astype(np.int32)
            yield b.slice(start, end - start), pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(found), "<i4")))

    return _with_column(docs, name, ArrayType(IntegerType()), add)


def decode_pieces(docs: DataFrame, path: str, ids: str = "ids", name: str = "text") -> DataFrame:
    """docs with the text of each array of ids."""
    shipped = docs.sparkSession.sparkContext.broadcast(load_vocabulary(path))

    def add(b: pa.RecordBatch):
        arrays, voc = b.column(ids), shipped.value
        for start, end in _parts(np.diff(arrays.offsets.to_numpy())):
            texts = [None if not x.is_valid else decode_ids(x.values.to_numpy().tolist(), voc) for x in arrays.slice(start, end - start)]
            yield b.slice(start, end - start), pa.array(texts, pa.string())

    return _with_column(docs, name, StringType(), add)
