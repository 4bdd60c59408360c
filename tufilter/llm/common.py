"""Shared helpers of the training-data operators: scratch tables, bounded samples, Arrow batches, broadcasts.

Everything here keeps three promises the operators rely on:

* intermediate tables go to the folder in ``spark.checkpoint.dir`` (shared by all executors), never to a local disk;
* what is collected to the driver is bounded by a parameter, whatever the size of the input;
* Python workers see a table in small slices, so a batch of very long texts does not have to fit in memory twice.
"""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Broadcast models are refused above this many bytes.
MAX_BROADCAST_BYTES = 64 << 20

_made: dict[str, list[str]] = {}


def scratch_root(spark: SparkSession) -> str:
    """Folder for intermediate tables: ``spark.checkpoint.dir`` or, on a local master only, a temporary folder."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return f"{root.rstrip('/')}/scratch-{spark.sparkContext.applicationId}"
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _made:
        _made[app] = [tempfile.mkdtemp(prefix="scratch-")]
    return f"file://{_made[app][0]}"


def scratch_path(spark: SparkSession, tag: str) -> str:
    return f"{scratch_root(spark)}/{tag}-{uuid.uuid4().hex[:12]}"


def materialize(df: DataFrame, tag: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write ``df`` as Parquet in the shared scratch folder and read it back: cuts lineage, survives lost executors."""
    return written(df, scratch_path(df.sparkSession, tag), partition_by)


def written(df: DataFrame, path: str, partition_by: list[str] | None = None) -> DataFrame:
    spark = df.sparkSession
    writer = df.write.option("compression", "zstd")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    _register_cleanup(spark)
    return spark.read.schema(df.schema).parquet(path)


_hooked: set[str] = set()


def _register_cleanup(spark: SparkSession) -> None:
    app = spark.sparkContext.applicationId
    if app not in _hooked:
        _hooked.add(app)
        atexit.register(drop_scratch, spark)


def remove_path(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def drop_scratch(spark: SparkSession) -> None:
    """Remove every scratch table of this application (also called when the driver's Python ends)."""
    try:
        remove_path(spark, scratch_root(spark))
    except Exception:  # noqa: BLE001  the JVM may be gone already when Python ends
        return


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def held_out(doc_id: Column, modulus: int, remainder: int) -> Column:
    """True for documents kept out of training: crc32 of the id as text, modulo ``modulus``; false for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % modulus == remainder, F.lit(False))


def bounded_sample(df: DataFrame, key: str, stratum: str, per_stratum: int, seed: int = 11) -> DataFrame:
    """About ``per_stratum`` rows of each stratum, chosen by a hash of ``key``: the same rows at any partitioning.

    One small aggregation counts the strata; the draw itself is a filter. A stratum with fewer rows is kept whole.
    The expected size is ``per_stratum``; the hash makes the excess a few standard deviations of a binomial.
    """
    counts = {r[0]: r[1] for r in df.groupBy(stratum).count().collect()}
    ranked = F.pmod(F.xxhash64(F.col(key), F.lit(seed)), F.lit(1 << 31))
    keep = F.lit(False)
    for value, count in sorted((k, v) for k, v in counts.items() if k is not None):
        bound = min(1 << 31, int((1 << 31) * per_stratum / max(count, 1)))
        keep = keep | ((F.col(stratum) == F.lit(value)) & (ranked < F.lit(bound)))
    return df.filter(keep)


def slices(batch: pa.RecordBatch, text: str, max_bytes: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cut a batch where its ``text`` column passes ``max_bytes``; a single longer row stays whole."""
    column = batch.column(batch.schema.get_field_index(text))
    if len(batch) == 0:
        return
    import pyarrow.compute as pc

    lengths = np.asarray(pc.fill_null(pc.binary_length(column), 0), dtype=np.int64)
    group = np.cumsum(lengths) // max_bytes
    cuts = np.flatnonzero(np.diff(group)) + 1
    start = 0
    for end in [*cuts.tolist(), len(batch)]:
        if end > start:
            yield batch.slice(start, end - start)
        start = end


def checked_broadcast(spark: SparkSession, value, nbytes: int, what: str):
    if nbytes > MAX_BROADCAST_BYTES:
        raise ValueError(f"{what} has {nbytes} bytes; the limit for a broadcast is {MAX_BROADCAST_BYTES}")
    return spark.sparkContext.broadcast(value)


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Lower the session's rows per Arrow batch, if it is higher: long texts then pass to Python in a few MB at a time."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key))
    if now <= 0 or now > rows:
        spark.conf.set(key, str(rows))


def give_back() -> None:
    """Return freed memory of this process to the system: a Python worker that waits for its next task keeps it otherwise."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def map_arrow(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch]], schema: str, text: str) -> DataFrame:
    """``mapInArrow`` over byte-bounded slices; ``make`` runs once in each task and returns the slice function."""

    def run(batches):
        each = make()
        for batch in batches:
            for part in slices(batch, text):
                yield each(part)
        del each
        give_back()

    small_batches(df.sparkSession)
    return df.mapInArrow(run, schema)


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, rounds: int = 60, balanced: bool = False) -> np.ndarray:
    """Ridge logistic regression by Newton steps on a bounded sample; the last weight is the intercept."""
    z = np.column_stack([x, np.ones(len(x))])
    share = np.ones(len(y))
    if balanced and 0 < y.sum() < len(y):
        share = np.where(y == 1, len(y) / (2 * y.sum()), len(y) / (2 * (len(y) - y.sum())))
    penalty = np.full(z.shape[1], ridge * len(y))
    penalty[-1] = 1e-9
    w = np.zeros(z.shape[1])
    for _ in range(rounds):
        p = sigmoid(z @ w)
        gradient = z.T @ (share * (p - y)) + penalty * w
        hessian = (z * (share * p * (1 - p) + 1e-9)[:, None]).T @ z + np.diag(penalty)
        step = np.linalg.solve(hessian, gradient)
        step *= min(1.0, 10.0 / max(np.abs(step).max(), 1e-12))
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def sigmoid(v: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(v, -40, 40)))
