"""Token counts as delta-maintained rollups.

A batch is a table of signed changes: an insert adds a document's counts, a delete
takes them away, a revision is the old count taken away and the new one added. The
ledger keeps each batch's sums by source, language and tokenizer version in a
folder of its own, named by the batch. A batch is written beside the ledger first
and becomes part of it by one rename; a batch that is there already is skipped, so
a replay or a retried job changes nothing and a crash leaves no half of one. Totals
are the sum over all batches.
"""

from __future__ import annotations

import base64
import uuid
from collections.abc import Callable
from functools import cache

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import map_frames, maybe_among, stored, texts_of

KEYS = ["source", "lang", "tokenizer_version"]
SUMS = ["n_docs", "n_tokens"]
_SCHEMA = "source string, lang string, tokenizer_version string, n_docs long, n_tokens long, batch string"


@cache
def _encoding(path: str):
    from tensorspark import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def byte_bpe_counter(path: str) -> Callable[[list[str]], list[int]]:
    """Counts with a vocabulary of byte-level merges, of whole texts."""
    return lambda texts: [len(x) for x in _encoding(path).encode_ordinary_batch(texts, num_threads=1)]


def counted(docs: DataFrame, counter: Callable[[list[str]], list[int]], version: str, text: str = "text") -> DataFrame:
    """doc_id, source, lang, tokenizer_version, n_tokens of every row; a null text has no tokens."""

    def run(frames):
        for pdf in frames:
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "source": pdf["source"], "lang": pdf["lang"], "tokenizer_version": version, "n_tokens": counter(texts_of(pdf))})

    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"), F.col(text).alias("text"))
    return map_frames(src, run, "doc_id long, source string, lang string, tokenizer_version string, n_tokens long", rows=256)


def inserts(counts: DataFrame) -> DataFrame:
    return counts.select(*KEYS, F.lit(1).cast("long").alias("n_docs"), "n_tokens")


def deletes(counts: DataFrame) -> DataFrame:
    return counts.select(*KEYS, F.lit(-1).cast("long").alias("n_docs"), (-F.col("n_tokens")).alias("n_tokens"))


def revisions(old: DataFrame, new: DataFrame) -> DataFrame:
    """Old counts out, new counts in; keys may change, too."""
    return deletes(old).unionByName(inserts(new))


class TokenLedger:
    """Batches under a folder that the cluster shares; one rename of a folder must be atomic there."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")
        self._at = spark._jvm.org.apache.hadoop.fs.Path
        self._fs = self._at(self.path).getFileSystem(spark._jsc.hadoopConfiguration())

    def _folder(self, batch: str) -> str:
        if not batch or "/" in batch or batch.startswith((".", "_")):
            raise ValueError("a batch needs a name without slashes that begins with a letter or digit")
        return f"{self.path}/batch={batch}"

    def committed(self, batch: str) -> bool:
        return self._fs.exists(self._at(self._folder(batch)))

    def commit(self, batch: str, deltas: DataFrame) -> bool:
        """Adds the batch's sums; False, and nothing is read or written, if the batch is there already.

        Sums are made in each task first, so one source with most rows is a row a
        task. Null keys are keys.
        """
        folder = self._folder(batch)
        if self.committed(batch):
            return False
        name = f"{batch}-{uuid.uuid4().hex}"
        sums = deltas.groupBy(*KEYS).agg(*(F.sum(c).cast("long").alias(c) for c in SUMS)).filter("n_docs <> 0 or n_tokens <> 0")
        sums.coalesce(1).write.parquet(f"{self.path}/_writing/{name}")
        written, target = self._at(f"{self.path}/_writing/{name}"), self._at(folder)
        if self._fs.exists(target) or not self._fs.rename(written, target):
            self._fs.delete(written, True)
            return False
        late = self._at(f"{folder}/{name}")  # where some file systems put a folder that is renamed onto another
        if self._fs.exists(late):
            self._fs.delete(late, True)
            return False
        return True

    def totals(self) -> DataFrame:
        """KEYS, n_docs, n_tokens; keys whose documents have all gone are left out. A ledger without a batch has none."""
        batches = self._fs.globStatus(self._at(f"{self.path}/batch=*"))
        got = self.spark.read.schema(_SCHEMA).option("basePath", self.path).parquet(f"{self.path}/batch=*") if batches else self.spark.createDataFrame([], _SCHEMA)
        return got.groupBy(*KEYS).agg(*(F.sum(c).alias(c) for c in SUMS)).filter("n_docs <> 0 or n_tokens <> 0")


def maintained(docs: DataFrame, labels: DataFrame, counter: Callable[[list[str]], list[int]], version: str, ledger: TokenLedger) -> DataFrame:
    """Totals after four batches: all documents in; toxic ones revised to their lower-cased text; those of low quality out; the first two replayed.

    A document that was revised goes out with its revised count. Rows without
    doc_id or labels stay as they came.
    """
    counts = stored(counted(docs, counter, version), "counts")
    marked = labels.filter("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max((F.col("toxic") == 1).cast("int")).alias("toxic"), F.max((F.col("quality") == 0).cast("int")).alias("low"))
    toxic, low = (marked.filter(f"{c} = 1").select("doc_id") for c in ("toxic", "low"))
    old = stored(counts.join(toxic, "doc_id", "left_semi"), "old")
    # texts aren't moved to meet the labels: those that may be toxic are counted where they are, and counts are joined
    changed = maybe_among(docs, F.col("doc_id").cast("long"), toxic).withColumn("text", F.lower("text"))
    new = stored(counted(changed, counter, version).join(toxic, "doc_id", "left_semi"), "new")
    now = counts.join(toxic, "doc_id", "left_anti").unionByName(new)
    inserted, revised = inserts(counts), revisions(old, new)
    ledger.commit("001-inserts", inserted)
    ledger.commit("002-revisions", revised)
    ledger.commit("003-deletes", deletes(now.join(low, "doc_id", "left_semi")))
    ledger.commit("001-inserts", inserted)
    ledger.commit("002-revisions", revised)
    return ledger.totals()
