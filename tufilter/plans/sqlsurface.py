"""SQL surface: temporary SQL functions, table functions, a vectorised scorer and a grouped measure.

The SQL functions are inlined by the optimizer like any expression. The Python parts are for exploration and small
results; no workload needs them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

FUNCTIONS = {
    "length_score": "(a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN coalesce(try_divide(a - b, sqrt(3.4D * (a + b))), 0D)",
    "side_ratio": "(a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN coalesce(try_divide(a - b, a + b), 0D)",
    "sigmoid": "(z DOUBLE) RETURNS DOUBLE RETURN 1D / (1D + exp(-z))",
    "word_count": "(t STRING) RETURNS INT RETURN regexp_count(coalesce(t, ''), '\\\\S+')",
}


class SegmentNgrams:
    """Table function: the word n-grams of a text with their places."""

    def eval(self, text: str, n: int) -> Iterator[tuple[int, str]]:
        words = (text or "").lower().split()
        for i in range(len(words) - n + 1):
            yield i, " ".join(words[i : i + n])


class ExplainUnit:
    """Table function: value, weight and contribution of each feature of a unit (maps of name to value and weight)."""

    def eval(self, values: dict, weights: dict) -> Iterator[tuple[str, float, float, float]]:
        for name, weight in sorted((weights or {}).items()):
            value = float((values or {}).get(name) or 0.0)
            yield name, value, float(weight), value * float(weight)


def register(spark: SparkSession) -> None:
    """Make the functions known to ``spark.sql``."""
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name} {body}")
    spark.udtf.register("segment_ngrams", F.udtf(SegmentNgrams, returnType="place: int, gram: string"))
    spark.udtf.register("explain_unit", F.udtf(ExplainUnit, returnType="feature: string, value: double, weight: double, contribution: double"))
    spark.udf.register("roc_auc", roc_auc)


@F.pandas_udf(DoubleType())
def roc_auc(score: pd.Series, gold: pd.Series) -> float:
    """Area under the ROC curve of a group by ranks (test sizes: a group is held in memory)."""
    known = score.notna() & gold.notna()
    rank, positive = score[known].rank(), gold[known] == 1
    n, m = int(positive.sum()), int((~positive).sum())
    return float((rank[positive].sum() - n * (n + 1) / 2) / (n * m)) if n and m else float("nan")


def unigram_scorer(spark: SparkSession, model: DataFrame, floor: float, max_bytes: int = 64 << 20):
    """Alternative look-up for medium models: an Arrow function over a sorted array of word hashes, mean log10 probability.

    ``model`` has (word, p). The array's size is checked before it is broadcast; a larger model is joined instead
    (``lm.perplexity``).
    """
    table = model.select(F.xxhash64("word").alias("h"), "p").orderBy("h")
    if model.count() * 16 > max_bytes:
        raise ValueError("the model is too large for a broadcast; use lm.perplexity")
    rows = table.toPandas()
    shared = spark.sparkContext.broadcast((rows["h"].to_numpy(), np.log10(rows["p"].to_numpy())))

    @F.pandas_udf(DoubleType())
    def score(hashes: pd.Series) -> pd.Series:
        keys, logs = shared.value

        def one(h: np.ndarray) -> float:
            if h is None or not len(h) or not len(keys):
                return float(np.log10(floor))
            at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
            return float(np.where(keys[at] == h, logs[at], np.log10(floor)).mean())

        return hashes.map(one)

    return lambda words: score(F.transform(words, lambda w: F.xxhash64(w)))


def latest_version(units: DataFrame, versions: DataFrame, by: str, time: str = "ts", value: str = "version") -> DataFrame:
    """As-of join: each unit gets the last version of its group at or before its time.

    A union and a running last value inside each (group, day) after carrying the last version over days, so a group's
    window covers one day of rows only.
    """
    from pyspark.sql import Window

    day = F.to_date(time)
    daily = versions.groupBy(by, day.alias("_day")).agg(F.max(F.struct(time, value)).alias("_m"))
    spans = daily.withColumn("_until", F.coalesce(F.lead("_day").over(Window.partitionBy(by).orderBy("_day")), F.lit("9999-12-31").cast("date")))
    left = units.withColumn("_day", day)
    # versions of earlier days: the last day before this one
    keys = left.select(by, "_day").distinct()
    carried = keys.alias("k").join(spans.alias("s"), (F.col(f"k.{by}") == F.col(f"s.{by}")) & (F.col("s._day") < F.col("k._day")) & (F.col("s._until") >= F.col("k._day")), "left")
    carried = carried.select(F.col(f"k.{by}").alias(by), F.col("k._day").alias("_day"), F.col(f"s._m.{value}").alias("_before"))
    kind = versions.schema[value].dataType
    marked = left.withColumn("_v", F.lit(None).cast(kind)).withColumn("_is", F.lit(1)).unionByName(
        versions.select(by, time, day.alias("_day"), F.col(value).alias("_v"), F.lit(0).alias("_is")), allowMissingColumns=True
    )
    order = Window.partitionBy(by, "_day").orderBy(time, "_is").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = marked.withColumn("_now", F.last("_v", ignorenulls=True).over(order)).filter("_is = 1")
    return seen.join(carried, [by, "_day"], "left").withColumn(value, F.coalesce("_now", "_before")).select(*units.columns, value)


def sql_length_scores(spark: SparkSession, units: DataFrame) -> DataFrame:
    """The length score through SQL, as a user would write it."""
    register(spark)
    units.createOrReplaceTempView("tu_units")
    return spark.sql("SELECT tu_id, length_score(CAST(length(coalesce(src, '')) AS DOUBLE), CAST(length(coalesce(tgt, '')) AS DOUBLE)) AS score FROM tu_units")


def contribution(names: list[str], weights: list[float]) -> Column:
    return F.map_from_arrays(F.array(*[F.lit(n) for n in names]), F.array(*[F.lit(w) for w in weights]))
