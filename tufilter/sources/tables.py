"""Given tables, scratch tables, and numbering of rows without a global window."""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet table; columns are pruned and filters pushed down by what the query uses."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_local: dict[str, str] = {}


def scratch(spark: SparkSession, tag: str) -> str:
    """A new path in the shared checkpoint folder (a temporary folder only where the master is local)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    app = spark.sparkContext.applicationId
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = "file://" + _local.setdefault(app, tempfile.mkdtemp(prefix="units-"))
    base = f"{root.rstrip('/')}/units-{app}"
    if base not in _local:
        _local[base] = base
        atexit.register(drop_scratch, spark, base)
    return f"{base}/{tag}-{uuid.uuid4().hex[:12]}"


def drop_scratch(spark: SparkSession, base: str) -> None:
    """Remove the scratch tables of this application (at the end of the driver's Python)."""
    try:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(base)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    except Exception:  # noqa: BLE001  the JVM may be gone already
        return


#: Spark removes the shuffle files of a query at its end where this is set
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write to scratch and read back: cuts lineage, so a lost executor repeats one stage only.

    The shuffle files of the write go with its end, since nothing reads them again; else they stay until the driver
    happens to collect its garbage.
    """
    spark = df.sparkSession
    path, before = scratch(spark, tag), spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def give_back() -> None:
    """Return freed memory of this process to the system: after a table was collected, the driver's Python holds it else."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def ordinal(df: DataFrame, order: list[str], bucket: list, into: str, within: list[str] | None = None) -> DataFrame:
    """Row numbers from 1 in the order of ``order``, separately for each value of ``within``.

    ``bucket`` are expressions that sort the same way as ``order`` but coarsely. Rows are numbered inside a bucket; a
    running sum over the buckets' sizes (a small table) gives each bucket its offset. No window sees all rows.
    """
    within = within or []
    names = [f"_b{i}" for i in range(len(bucket))]
    marked = df.select("*", *[e.alias(n) for e, n in zip(bucket, names)])
    keys = within + names
    by = [F.desc(o[1:]) if o.startswith("-") else F.asc(o) for o in order]
    sizes = marked.groupBy(*keys).agg(F.count("*").alias("_size"))
    before = F.sum("_size").over(Window.partitionBy(*within).orderBy(*names).rowsBetween(Window.unboundedPreceding, -1))
    offsets = sizes.select(*keys, F.coalesce(before, F.lit(0)).alias("_before"))
    numbered = marked.withColumn("_n", F.row_number().over(Window.partitionBy(*keys).orderBy(*by)))
    joined = numbered.join(offsets.select(*[F.col(k).alias(f"_o_{k}") for k in keys], "_before"), [F.col(k).eqNullSafe(F.col(f"_o_{k}")) for k in keys])
    return joined.withColumn(into, F.col("_n") + F.col("_before")).select(*df.columns, into)


SPAN = 32768  #: ids in one set of bits


def numbered_by_id(df: DataFrame, key: str, into: str) -> DataFrame:
    """Row numbers from 1 in the order of a whole number ``key``; the other columns are not moved.

    The ids of each span are a set of bits (4 kB), so a row's number is the offset of its span and the bits up to its own.
    Rows with null or repeated ids have no place there; a table that has any is numbered by ``ordinal``.
    """
    span, place = F.shiftright(F.col(key).cast("long"), 15), F.col(key).cast("long").bitwiseAND(SPAN - 1)
    marked = df.select(span.alias("_span"), place.alias("_place"))
    sets = materialize(marked.groupBy("_span").agg(F.bitmap_construct_agg("_place").alias("_bits"), F.count("*").alias("_size")), "id-sets")
    rows, ids = sets.agg(F.sum("_size"), F.sum(F.bitmap_count("_bits"))).first()
    if rows != ids:
        return ordinal(df, [key], [F.floor(F.col(key) / 4096)], into)
    before = F.sum("_size").over(Window.partitionBy().orderBy("_span").rowsBetween(Window.unboundedPreceding, -1))  # a row for each span
    offsets = sets.select(F.col("_span").alias("_of"), "_bits", F.coalesce(before, F.lit(0)).alias("_before"))
    at = F.floor(place / 8).cast("int")
    byte = F.conv(F.hex(F.substring("_bits", at + 1, F.lit(1))), 16, 10).cast("int")
    upto = F.bitmap_count(F.substring("_bits", F.lit(1), at)) + F.bit_count(byte.bitwiseAND(F.expr(f"shiftleft(2, cast({key} & 7 as int)) - 1")))
    return df.join(F.broadcast(offsets), span == F.col("_of")).select(*df.columns, (upto + F.col("_before")).cast("long").alias(into))
