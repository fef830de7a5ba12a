"""Token counts as rollups that signed deltas keep up to date.

The store is a folder of small tables, one for each committed batch: signed sums of
documents and tokens by source, language and tokenizer version. An insert adds a document's
counts, a delete takes them away, a revision does both with old and new. Totals are the sum
over all batches, so batches commute. A batch is written to a folder named by its id and
counts once its success marker is there: committing the same id again changes nothing, and
a commit that lost its driver or executors half-way is simply written again. The id alone
names a batch: other changes under an id that is there are taken for the same batch.
``compact`` folds all batches into one base table with the list of their ids, so totals do not
read all history; folded ids still count as committed.

Defined cases: null texts count as documents without tokens; null sources and languages are
keys of their own; empty batches commit; a group whose counts are all zero is left out of
the totals; an unknown operation is refused.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tightgraph.llm.batches import runs

KEYS = ("source", "lang", "tokenizer")
_SCHEMA = "source string, lang string, tokenizer string, n_docs long, n_tokens long"
#: Counters by version name; each takes a list of texts and gives a list of counts.
Counter = Callable[[list[str]], list[int]]


def word_counter(texts: list[str]) -> list[int]:
    """Words between ASCII white space."""
    return [len(t.encode("utf-8", "surrogatepass").split()) for t in texts]


class BytePairCounter:
    """Byte-level BPE counts from a public rank file; the file is read where the object is made and travels as bytes."""

    def __init__(self, path: str = "/opt/tokenizers/byte_bpe_50k.tiktoken", pattern: str | None = None):
        with open(path, "rb") as file:
            self.ranks = file.read()
        if pattern is None:
            from tightgraph import _tokenizer_assets

            pattern = _tokenizer_assets.PATTERN
        self.pattern, self.encoding = pattern, None

    def __getstate__(self):
        return {"ranks": self.ranks, "pattern": self.pattern, "encoding": None}

    def __call__(self, texts: list[str]) -> list[int]:
        if self.encoding is None:
            import base64

            import tiktoken

            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, self.ranks.splitlines()) if a}
            self.encoding = tiktoken.Encoding("counted", pat_str=self.pattern, mergeable_ranks=ranks, special_tokens={})
        return [len(self.encoding.encode_ordinary(t)) for t in texts]


def _count_batches(counters: dict[str, Counter]):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in runs(batch, "text"):
                texts = [t or "" for t in part.column("text").to_pylist()]
                for name, count in counters.items():
                    columns = [part.column(k) for k in ("source", "lang", "sign")]
                    yield pa.RecordBatch.from_arrays(
                        [*columns, pa.array([name] * len(texts), pa.string()), pa.array(count(texts), pa.int64())], ["source", "lang", "sign", "tokenizer", "tokens"]
                    )

    return work


def deltas(changes: DataFrame, counters: dict[str, Counter], text_col: str = "text", source_col: str = "source", lang_col: str = "lang", op_col: str = "op") -> DataFrame:
    """Signed sums of a batch. ``op`` is insert, delete, or the two halves of a revision: revise_from and revise_to."""
    op = F.col(op_col)
    sign = (
        F.when(op.isin("insert", "revise_to"), 1)
        .when(op.isin("delete", "revise_from"), -1)
        .otherwise(F.raise_error(F.concat(F.lit("unknown operation "), F.coalesce(op, F.lit("null")))).cast("int"))
    )
    rows = changes.select(
        F.col(source_col).cast("string").alias("source"), F.col(lang_col).cast("string").alias("lang"), sign.alias("sign"), F.col(text_col).cast("string").alias("text")
    )
    counted = rows.mapInArrow(_count_batches(counters), "source string, lang string, sign int, tokenizer string, tokens long")
    return counted.groupBy(*KEYS).agg(F.sum("sign").cast("long").alias("n_docs"), F.sum(F.col("sign") * F.col("tokens")).cast("long").alias("n_tokens"))


class RollupStore:
    """Committed batches under one folder that driver and executors share."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder.rstrip("/")

    def _path(self, batch_id: str) -> str:
        if not re.fullmatch(r"[A-Za-z0-9_.-]+", batch_id) or batch_id.startswith(("_", ".")):
            raise ValueError("batch ids are letters, digits, dots, dashes and inner underscores")
        return f"{self.folder}/batch-{batch_id}"

    def _fs(self, path: str):
        jvm = self.spark._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(self.spark._jsc.hadoopConfiguration()), where

    def _done(self, folder: str) -> bool:
        fs, path = self._fs(f"{folder}/_SUCCESS")
        return bool(fs.exists(path))

    def _names(self, prefix: str) -> list[str]:
        fs, path = self._fs(self.folder)
        names = (s.getPath().getName() for s in fs.listStatus(path)) if fs.exists(path) else ()
        return sorted(n.removeprefix(prefix) for n in names if n.startswith(prefix))

    def _base(self) -> int | None:
        """Number of the latest base whose table and id list are both complete."""
        whole = [int(k) for k in self._names("base-") if self._done(f"{self.folder}/base-{k}") and self._done(f"{self.folder}/ids-{k}")]
        return max(whole, default=None)

    def _folded(self, base: int | None) -> DataFrame:
        if base is None:
            return self.spark.createDataFrame([], "batch_id string")
        return self.spark.read.schema("batch_id string").parquet(f"{self.folder}/ids-{base}")

    def committed(self, batch_id: str) -> bool:
        if self._done(self._path(batch_id)):
            return True
        return not self._folded(self._base()).where(F.col("batch_id") == batch_id).isEmpty()

    def compact(self) -> int:
        """Fold all committed batches into a new base; the folders of what it holds go once it is complete. Returns how many were folded."""
        base, fresh = self._base(), self.batches()
        if not fresh:
            return 0
        number = 0 if base is None else base + 1
        self._totals(base, fresh).write.mode("overwrite").parquet(f"{self.folder}/base-{number}")
        ids = self._folded(base).unionByName(self.spark.createDataFrame([(b,) for b in fresh], "batch_id string"))
        ids.write.mode("overwrite").parquet(f"{self.folder}/ids-{number}")
        gone = [self._path(b) for b in fresh] + ([] if base is None else [f"{self.folder}/base-{base}", f"{self.folder}/ids-{base}"])
        for folder in gone:
            fs, path = self._fs(folder)
            fs.delete(path, True)
        return len(fresh)

    def commit(self, batch_id: str, changes: DataFrame, counters: dict[str, Counter], **columns) -> bool:
        """Write a batch's deltas; False if this id is already there."""
        if self.committed(batch_id):
            return False
        deltas(changes, counters, **columns).write.mode("overwrite").parquet(self._path(batch_id))
        return True

    def batches(self) -> list[str]:
        """Ids of the committed batches that no base holds."""
        ids = [b for b in self._names("batch-") if self._done(self._path(b))]
        held = {r["batch_id"] for r in self._folded(self._base()).where(F.col("batch_id").isin(ids)).collect()} if ids else set()
        return [b for b in ids if b not in held]

    def _totals(self, base: int | None, batches: list[str]) -> DataFrame:
        paths = [self._path(b) for b in batches] + ([] if base is None else [f"{self.folder}/base-{base}"])
        if not paths:
            return self.spark.createDataFrame([], _SCHEMA)
        rows = self.spark.read.schema(_SCHEMA).parquet(*paths)
        return rows.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens")).where("n_docs <> 0 OR n_tokens <> 0")

    def totals(self) -> DataFrame:
        """Documents and tokens of each group over the base and all batches after it."""
        return self._totals(self._base(), self.batches())
