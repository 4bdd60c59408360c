"""Delta-maintained token rollups.

A change says what a document counted before (``old_*``, null for an insert) and what it counts now (``new_*``, null for
a delete). Each side becomes one signed row, so a batch of inserts, deletes and revised counts is one additive
aggregate by source, language and tokenizer version. A batch is committed under its id: its aggregate is written to a
folder of that name, and a batch whose folder is complete is not written again, so a repeated commit changes nothing.
Totals are the sum of the last snapshot and the deltas after it; ``compact`` makes a new snapshot.

Scale: one partial aggregation per batch, whatever its size; totals read the small delta tables only.

Nulls and edge cases: a null source, language or version is a group of its own; a change with two null sides counts
nothing; a null count is 0; groups whose documents and tokens are both 0 are left out of the totals; repeated rows are
separate changes; a batch without changes commits an empty delta; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

KEYS = ["source", "lang", "tokenizer"]
SCHEMA = "source string, lang string, tokenizer string, n_docs bigint, n_tokens bigint"
CHANGES = "tokenizer string, old_source string, old_lang string, old_tokens bigint, new_source string, new_lang string, new_tokens bigint, op string"


def inserts(counted: DataFrame, tokenizer: str) -> DataFrame:
    """Changes that add counted documents (columns source, lang, n_tokens)."""
    none = F.lit(None)
    return counted.select(
        F.lit(tokenizer).alias("tokenizer"), none.cast("string").alias("old_source"), none.cast("string").alias("old_lang"), none.cast("long").alias("old_tokens"),
        F.col("source").alias("new_source"), F.col("lang").alias("new_lang"), F.col("n_tokens").cast("long").alias("new_tokens"), F.lit("insert").alias("op"),
    )


def deletes(counted: DataFrame, tokenizer: str) -> DataFrame:
    none = F.lit(None)
    return counted.select(
        F.lit(tokenizer).alias("tokenizer"), F.col("source").alias("old_source"), F.col("lang").alias("old_lang"), F.col("n_tokens").cast("long").alias("old_tokens"),
        none.cast("string").alias("new_source"), none.cast("string").alias("new_lang"), none.cast("long").alias("new_tokens"), F.lit("delete").alias("op"),
    )


def revisions(counted: DataFrame, tokenizer: str) -> DataFrame:
    """Changes from ``old_tokens`` to ``n_tokens`` for documents that keep their source and language."""
    return counted.select(
        F.lit(tokenizer).alias("tokenizer"), F.col("source").alias("old_source"), F.col("lang").alias("old_lang"), F.col("old_tokens").cast("long").alias("old_tokens"),
        F.col("source").alias("new_source"), F.col("lang").alias("new_lang"), F.col("n_tokens").cast("long").alias("new_tokens"), F.lit("revise").alias("op"),
    )


def signed_delta(changes: DataFrame) -> DataFrame:
    """Additive aggregate of a batch of changes."""
    side = lambda s, sign: F.struct(
        F.col(f"{s}_source").alias("source"), F.col(f"{s}_lang").alias("lang"), F.lit(sign).cast("long").alias("n_docs"), (F.lit(sign) * F.coalesce(F.col(f"{s}_tokens"), F.lit(0))).cast("long").alias("n_tokens")
    )
    old, new = F.col("op").isin("delete", "revise"), F.col("op").isin("insert", "revise")
    both = F.filter(F.array(F.when(old, side("old", -1)), F.when(new, side("new", 1))), lambda s: s.isNotNull())
    rows = changes.select("tokenizer", F.explode(both).alias("s"))
    return rows.groupBy(F.col("s.source").alias("source"), F.col("s.lang").alias("lang"), "tokenizer").agg(F.sum("s.n_docs").alias("n_docs"), F.sum("s.n_tokens").alias("n_tokens"))


class TokenRollup:
    """Totals kept below ``path``, a folder that driver and executors share."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self, path: str):
        jvm = self.spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), where

    def _complete(self, kind: str) -> list[str]:
        """Names of the folders of a kind that a finished write has marked."""
        fs, where = self._fs(f"{self.path}/{kind}")
        if not fs.exists(where):
            return []
        names = [f.getPath().getName() for f in fs.listStatus(where)]
        return sorted(n for n in names if fs.exists(self._fs(f"{self.path}/{kind}/{n}/_SUCCESS")[1]))

    def commit(self, batch_id: str, changes: DataFrame) -> bool:
        """Apply a batch once. False if a batch of this id is committed already (nothing is read or written then)."""
        if batch_id in self.committed():
            return False
        # an unfinished folder of an earlier attempt is overwritten; the mark comes last, in one step
        signed_delta(changes).write.mode("overwrite").parquet(f"{self.path}/deltas/{batch_id}")
        return True

    def committed(self) -> set[str]:
        return set(self._complete("deltas")) | set(self._in_snapshot()[1])

    def _in_snapshot(self) -> tuple[str | None, list[str]]:
        names = self._complete("snapshots")
        if not names:
            return None, []
        rows = self.spark.read.text(f"{self.path}/snapshot_batches/{names[-1]}").collect()
        return names[-1], [r.value for r in rows if r.value]

    def totals(self) -> DataFrame:
        last, inside = self._in_snapshot()
        paths = [f"{self.path}/snapshots/{last}"] if last else []
        paths += [f"{self.path}/deltas/{b}" for b in self._complete("deltas") if b not in inside]
        rows = self.spark.read.schema(SCHEMA).parquet(*paths) if paths else self.spark.createDataFrame([], SCHEMA)
        return rows.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens")).filter("n_docs <> 0 or n_tokens <> 0")

    def compact(self) -> None:
        """Fold all committed deltas into a new snapshot; readers use it once it is complete."""
        name = f"{len(self._complete('snapshots')):08d}"
        batches = sorted(self.committed())
        self.spark.createDataFrame([(b,) for b in batches], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/snapshot_batches/{name}")
        self.totals().write.mode("overwrite").parquet(f"{self.path}/snapshots/{name}")
