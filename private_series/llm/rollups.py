"""Token counts as delta-maintained rollups.

Changes to documents come in batches: an insert has an after image, a delete a before image, a
revision both.  Each image is one signed row; a batch is summed to one row for each source, language and
tokenizer version and written as one folder of deltas.  Totals are the sum over committed folders,
so reading them costs as much as the number of groups and batches, not of documents.

A tokenizer version is a name in VERSIONS: a byte-pair vocabulary, the piece search of ``pieces`` or a plain pattern.  ``token_counts`` counts under
several versions in one pass over whole texts.

Commits are atomic and idempotent: deltas are written aside and the folder is renamed to the batch's name in one step, which fails if
the name is taken.  A batch that broke off has no folder; of two writers of one batch one wins.  A batch that comes again has
no effect, and raises if its changes aren't the ones applied.  ``compact`` sums the folders committed so far into one that
remembers their ids.

Edge cases: null source, language or version are groups of their own; null texts and null counts are 0; a delete without its
insert makes totals negative, as signs say; groups whose documents and tokens are both 0 are left out;
repeated rows count each; an empty batch commits with no effect; extra columns are ignored; any text is a batch id.
"""

from __future__ import annotations

import base64
import uuid
from collections.abc import Callable, Iterator
from urllib.parse import quote, unquote

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from private_series.llm.common import delete_path, forget_later, shared_dir

KEYS = ["source", "lang", "version"]
SCHEMA = "source string, lang string, version string, documents long, tokens long"

#: Where the public vocabularies lie; another folder can be passed.
FOLDER = "/opt/tokenizers"
#: Pattern that cuts texts before byte pairs are merged (fixed value of the vocabularies).
CUTS = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Tokenizer versions that are plain patterns, countable in SQL too.
PATTERNS = {"words-1": r"[^\x20\x09-\x0D]+", "pieces-2": r"[A-Za-z]+|[0-9]|[^\x00-\x7F]+|[!-/:-@\[-`{-~]"}


def byte_pairs(file: str) -> Callable[[str], Callable[[str], int]]:
    def load(folder: str) -> Callable[[str], int]:
        import tiktoken

        with open(f"{folder}/{file}", "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        encode = tiktoken.Encoding(file, pat_str=CUTS, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        return lambda text: len(encode(text))

    return load


def searched_pieces(file: str) -> Callable[[str], Callable[[str], int]]:
    def load(folder: str) -> Callable[[str], int]:
        from private_series.llm import pieces

        encoder = pieces.Encoder(pieces.load_vocabulary(f"{folder}/{file}"))
        return lambda text: len(encoder.encode(text)) // 4

    return load


#: Versions by name: from the folder of vocabularies to a function that counts a text's tokens.
VERSIONS = {"bytes-50k": byte_pairs("byte_bpe_50k.tiktoken"), "bytes-multi-50k": byte_pairs("byte_bpe_multi_50k.tiktoken"), "pieces-32k": searched_pieces("piece_bpe_32k.model")}
_counters: dict[tuple[str, str], Callable[[str], int]] = {}  # of this worker process


def token_counts(docs: DataFrame, counts: dict[str, tuple[str, str]], folder: str = FOLDER) -> DataFrame:
    """docs with columns of token counts: name -> (version, text column); text columns are dropped.

    A count whose text column is null is 0.
    """
    texts = sorted({c for _, c in counts.values()})
    kept = [c for c in docs.columns if c not in texts]
    schema = ", ".join([*(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in kept), *(f"`{c}` long" for c in counts)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            columns = {c: b.column(c).to_pylist() for c in texts}
            out = []
            for version, text in counts.values():
                if (folder, version) not in _counters:
                    _counters[folder, version] = VERSIONS[version](folder)
                count = _counters[folder, version]
                out.append(pa.array([count(t) if t else 0 for t in columns[text]], pa.int64()))
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in kept), *out], [*kept, *counts])

    return docs.mapInArrow(run, schema)


def counted(docs: DataFrame, version: str, text: str = "text") -> DataFrame:
    """docs' images under a pattern: doc_id, source, lang, version, tokens."""
    n = F.coalesce(F.regexp_count(F.col(text), F.lit(PATTERNS[version])), F.lit(0)).cast("long")
    return docs.select("doc_id", "source", "lang", F.lit(version).alias("version"), n.alias("tokens"))


def signed(after: DataFrame | None = None, before: DataFrame | None = None) -> DataFrame:
    """Signed rows of a batch: images that come (+1) and images that go (-1)."""
    parts = [x.select(*KEYS, "tokens", F.lit(s).alias("sign")) for x, s in ((after, 1), (before, -1)) if x is not None]
    return parts[0].unionByName(parts[1]) if len(parts) == 2 else parts[0]


class Rollup:
    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark, self.path = spark, path or f"{shared_dir(spark)}/rollup-{uuid.uuid4().hex}"
        if path is None:
            forget_later(spark, self.path)

    def _fs(self):
        jvm = self.spark.sparkContext._jvm
        root = jvm.org.apache.hadoop.fs.Path(self.path)
        return jvm, root, root.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def _publish(self, staged: str, name: str) -> bool:
        """Rename a finished folder to its name in one step; False if the name is taken."""
        jvm, root, fs = self._fs()
        rename = jvm.org.apache.hadoop.fs.Options.Rename
        none = self.spark.sparkContext._gateway.new_array(rename, 0)
        target = jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        if fs.exists(target):
            return False
        context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(root.toUri(), self.spark.sparkContext._jsc.hadoopConfiguration()) if root.toUri().getScheme() else jvm.org.apache.hadoop.fs.FileContext.getFileContext(self.spark.sparkContext._jsc.hadoopConfiguration())
        try:
            context.rename(jvm.org.apache.hadoop.fs.Path(staged), target, none)
        except Exception:
            if fs.exists(target):  # another writer of the same batch was first
                return False
            raise
        return True

    def _folders(self) -> list[str]:
        """Names of committed folders, a compacted one without those it holds."""
        _, root, fs = self._fs()
        if not fs.exists(root):
            return []
        names = {s.getPath().getName() for s in fs.listStatus(root)}
        whole = {n for n in names if n.startswith(("batch-", "sum-"))}
        return sorted(whole - {b for n in whole if n.startswith("sum-") for b in self._held(n)})

    def _held(self, name: str) -> list[str]:
        return [r["id"] for r in self.spark.read.schema("id string").json(f"{self.path}/{name}/_held").collect()]

    def committed(self) -> set[str]:
        found = set()
        for n in self._folders():
            found |= {n} if n.startswith("batch-") else {b for b in self._held(n) if b.startswith("batch-")}
        return {unquote(n.removeprefix("batch-")) for n in found}

    def _same(self, name: str, deltas: DataFrame) -> bool:
        """Whether the folder of a batch holds these deltas; a compacted one can't tell and is trusted."""
        if name not in self._folders():
            return True
        mark = lambda df: df.agg(F.count(F.lit(1)), F.sum(F.xxhash64(*[F.col(c) for c in ("source", "lang", "version", "documents", "tokens")]).cast("decimal(38,0)"))).first()
        return mark(deltas) == mark(self.spark.read.schema(SCHEMA).parquet(f"{self.path}/{name}"))

    def commit(self, batch_id: str, changes: DataFrame) -> bool:
        """Apply a batch; False if it was applied before (ValueError if with other changes)."""
        name = f"batch-{quote(batch_id, safe='')}"
        tokens = F.coalesce("tokens", F.lit(0)) * F.col("sign")
        deltas = changes.groupBy(*KEYS).agg(F.sum("sign").cast("long").alias("documents"), F.sum(tokens).cast("long").alias("tokens"))
        if batch_id not in self.committed():
            staged = f"{self.path}/_staged-{uuid.uuid4().hex}"
            deltas.write.parquet(staged)
            if self._publish(staged, name):
                return True
            delete_path(self.spark, staged)
        if not self._same(name, deltas):
            raise ValueError(f"batch {batch_id!r} was applied with other changes")
        return False

    def totals(self) -> DataFrame:
        folders = self._folders()
        if not folders:
            return self.spark.createDataFrame([], SCHEMA)
        rows = self.spark.read.schema(SCHEMA).parquet(*[f"{self.path}/{n}" for n in folders])
        return rows.groupBy(*KEYS).agg(F.sum("documents").alias("documents"), F.sum("tokens").alias("tokens")).where("documents <> 0 or tokens <> 0")

    def compact(self) -> None:
        """Sum the committed folders into one, published in one step; their own files go afterwards."""
        folders = self._folders()
        if len(folders) < 2:
            return
        held = sorted({*folders, *(f"batch-{quote(b, safe='')}" for b in self.committed())})
        staged = f"{self.path}/_staged-{uuid.uuid4().hex}"
        self.totals().write.parquet(staged)
        self.spark.createDataFrame([(n,) for n in held], "id string").coalesce(1).write.json(f"{staged}/_held")
        self._publish(staged, f"sum-{uuid.uuid4().hex}")
        for n in folders:
            delete_path(self.spark, f"{self.path}/{n}")
