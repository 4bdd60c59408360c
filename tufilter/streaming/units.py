"""Streams of units: stateless rules, de-duplication, acceptance rates in windows, running word budgets.

The reference is a batch method; this module is an extension for users who receive units continuously.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import StructType

from tufilter.functions.text import word_count
from tufilter.operators.classify import LinearModel
from tufilter.operators.langid import detect_by_stopwords
from tufilter.operators.rules import REJECTED, RuleConfig, apply_rules
from tufilter.sources.tables import load_table, scratch


def unit_stream(spark: SparkSession, path: str, ddl: str | StructType) -> DataFrame:
    """The Parquet files of a folder, or one Parquet file, as a stream with a declared schema."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    reader = spark.readStream.schema(ddl)
    if where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(where).isDirectory():
        return reader.parquet(path)
    folder, name = path.rsplit("/", 1)
    return reader.option("pathGlobFilter", name).parquet(folder)


def score_stream(units: DataFrame, config: RuleConfig = RuleConfig(), model: LinearModel | None = None) -> DataFrame:
    """Rules on a stream; with a frozen model whose features are columns of the stream, also the probability."""
    ruled = apply_rules(units, config)
    if model is None:
        return ruled
    return ruled.withColumn("score", F.when(F.col("passed"), model.probability()).otherwise(F.lit(REJECTED)))


def dedupe_stream(units: DataFrame, time: str = "ts", delay: str = "1 hour") -> DataFrame:
    """First unit of each pair of texts within the watermark."""
    digest = F.md5(F.concat_ws("\u0001", F.lower("src"), F.lower("tgt")))
    return units.withColumn("_d", digest).withWatermark(time, delay).dropDuplicatesWithinWatermark(["_d"]).drop("_d")


def acceptance(events: DataFrame, window: Column, delay: str | None = "2 hours", time: str = "ts") -> DataFrame:
    """Accepted share per window (tumbling, sliding or session); an event of type error counts as a rejected unit."""
    if delay:
        events = events.withWatermark(time, delay)
    counted = events.groupBy(window.alias("w")).agg(F.count("*").alias("units"), F.count_if(F.col("event_type") != "error").alias("accepted"))
    return counted.select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), "units", "accepted")


def join_late_scores(units: DataFrame, scores: DataFrame, within: str = "1 hour", delay: str = "10 minutes") -> DataFrame:
    """Units joined with scores that arrive up to ``within`` after them (an interval join of two streams)."""
    u = units.withWatermark("ts", delay).alias("u")
    s = scores.withWatermark("ts", delay).select(F.col("tu_id").alias("_id"), "score", F.col("ts").alias("_ts")).alias("s")
    inside = (F.col("tu_id") == F.col("_id")) & (F.col("_ts") >= F.col("ts")) & (F.col("_ts") <= F.col("ts") + F.expr(f"INTERVAL {within}"))
    return u.join(s, inside).drop("_id", "_ts")


def late_rows(query: StreamingQuery) -> int:
    """Rows that a query's state operators have dropped as later than the watermark."""
    return sum(int(o.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for o in p["stateOperators"])


def running_budget(units: DataFrame, budget: int, by: str = "source") -> DataFrame:
    """Units as long as the words of their group stay within the budget; state is the number of words used."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        used = state.get[0] if state.exists else 0
        kept = []
        for frame in frames:
            for row in frame.sort_values("id").itertuples(index=False):
                if used + row.words <= budget:
                    used += row.words
                    kept.append((key[0], row.id, row.words, used))
        state.update((used,))
        yield pd.DataFrame(kept, columns=["source", "id", "words", "used"])

    return units.groupBy(by).applyInPandasWithState(step, "source string, id long, words long, used long", "used long", "append", GroupStateTimeout.NoTimeout)


def drain(stream: DataFrame, tag: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return the result as a table.

    The sink is idempotent: a batch overwrites the folder of its own number, so a replayed batch changes nothing.
    """
    spark = stream.sparkSession
    out = scratch(spark, tag)
    last: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")
        last.append(number)

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", scratch(spark, f"{tag}-state")).foreachBatch(write).trigger(availableNow=True).start()
    query.awaitTermination()
    if not last:
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{out}/batch={last[-1]}")
    return spark.read.schema(stream.schema).parquet(*[f"{out}/batch={n}" for n in sorted(set(last))])


def rule_scores_of_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as a stream: word rule and language rule (the declared language is expected), -100 if rejected."""
    docs = unit_stream(spark, f"{sf_dir}/documents.parquet", "doc_id bigint, text string, lang string, source string")
    words = word_count("text")
    ok = (words >= 10) & (detect_by_stopwords("text") == F.col("lang"))
    return drain(docs.select("doc_id", words.alias("words"), F.when(~F.coalesce(ok, F.lit(False)), F.lit(REJECTED)).alias("score")), "stream-rules")


def acceptance_of_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Acceptance per hour of the events."""
    ddl = load_table(spark, sf_dir, "events").select("ts", "event_type").schema
    events = unit_stream(spark, f"{sf_dir}/events.parquet", ddl)
    return drain(acceptance(events, F.window("ts", "1 hour"), delay=None).drop("window_end"), "stream-acceptance", "complete")
