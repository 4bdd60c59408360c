"""Reports over units and documents: cubes, histograms, per-source tops, runtime and shuffle cost."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def source_report(docs: DataFrame, kept: Column) -> DataFrame:
    """Documents, kept documents and words by source and language, with all subtotals (cube); level tells them apart."""
    marked = docs.select("source", "lang", kept.cast("int").alias("kept"), F.size(F.regexp_extract_all(F.coalesce("text", F.lit("")), F.lit(r"\S+"), F.lit(0))).alias("words"))
    return marked.cube("source", "lang").agg(F.count("*").alias("docs"), F.sum("kept").cast("bigint").alias("kept"), F.sum("words").cast("bigint").alias("words"), F.grouping_id().cast("bigint").alias("level"))


def histogram(df: DataFrame, value: str, width: float, lo: float, hi: float) -> DataFrame:
    """Rows per bin of a value, the outermost bins open: one partial and final aggregation, bounded result."""
    inside = F.least(F.greatest(F.col(value), F.lit(lo)), F.lit(hi))
    return df.groupBy(F.floor(inside / width).cast("bigint").alias("bin")).agg(F.count("*").alias("units"))


def quantiles(df: DataFrame, value: str, by: list[str], shares: list[float], accuracy: int = 10_000) -> DataFrame:
    """Approximate quantiles per group in bounded memory."""
    return df.groupBy(*by).agg(F.percentile_approx(value, F.array(*[F.lit(s) for s in shares]), F.lit(accuracy)).alias("quantiles"))


def best_per_group(df: DataFrame, group: str, score: str, key: str, k: int) -> DataFrame:
    """The k best rows of each group (ties by key): a ranking window that keeps k rows per group and task first."""
    order = Window.partitionBy(group).orderBy(F.desc(score), key)
    return df.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)


def run_cost(spark: SparkSession, query: Callable[[], DataFrame]) -> dict[str, float]:
    """Seconds, rows, rows a second, and bytes written to shuffles and spilled by the stages of one run."""
    store = spark.sparkContext._jsc.sc().statusStore()
    numbers = spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0)

    def stages() -> dict:
        found = store.stageList(None, False, False, numbers, None)
        return {(s.stageId(), s.attemptId()): s for s in (found.apply(i) for i in range(found.size()))}

    before = set(stages())
    began = time.time()
    rows = query().count()
    seconds = time.time() - began
    new = [s for k, s in stages().items() if k not in before]
    return {
        "seconds": seconds, "rows": rows, "rows_per_second": rows / max(seconds, 1e-9), "stages": len(new), "shuffle_bytes": sum(s.shuffleWriteBytes() for s in new),
        "spilled_bytes": sum(s.diskBytesSpilled() for s in new), "task_seconds": sum(s.executorRunTime() for s in new) / 1000,
    }
