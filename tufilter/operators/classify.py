"""Logistic regression on the automatically labelled sample, and scoring as one generated expression."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class LRConfig:
    """L2 with strength 1 / (c * n) and no standardisation matches the usual single-machine default objective."""

    c: float = 1.0
    reg_param: float | None = None  #: overrides 1 / (c * n)
    elastic_net: float = 0.0
    standardize: bool = False
    max_iter: int = 200
    tol: float = 1e-8
    balance: bool = False


@dataclass(frozen=True)
class LinearModel:
    names: tuple[str, ...]
    weights: tuple[float, ...]
    intercept: float

    def margin(self) -> Column:
        out = F.lit(self.intercept)
        for n, w in zip(self.names, self.weights):
            out = out + F.lit(w) * F.coalesce(F.col(n), F.lit(0.0))
        return out

    def probability(self) -> Column:
        """Narrow, no Python: weights are literals of the plan."""
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-self.margin()))


def constant_features(sample: DataFrame, names: list[str]) -> list[str]:
    """Features with one value only; the intercept takes their place."""
    row = sample.agg(*[(F.max(n) - F.min(n)).alias(n) for n in names]).first()
    return [n for n in names if not row[n]]


def train_classifier(sample: DataFrame, names: list[str], label: str = "auto_label", config: LRConfig = LRConfig()) -> LinearModel:
    """Fit on the training draw (about 1,700 rows, one partition); an error if it has one class only."""
    sample = sample.select(*[F.coalesce(F.col(n).cast("double"), F.lit(0.0)).alias(n) for n in names], F.col(label).cast("double").alias(label)).coalesce(1).cache()
    try:
        counts = {r[0]: r[1] for r in sample.groupBy(label).count().collect()}
        if len(counts) != 2:
            raise ValueError(f"the training sample has {len(counts)} class(es); two are needed")
        n = sum(counts.values())
        reg = config.reg_param if config.reg_param is not None else 1.0 / (config.c * n)
        lr = LogisticRegression(
            featuresCol="features", labelCol=label, regParam=reg, elasticNetParam=config.elastic_net, standardization=config.standardize, maxIter=config.max_iter, tol=config.tol
        )
        if config.balance:
            sample = sample.withColumn("_w", F.when(F.col(label) == 1.0, n / (2 * counts[1.0])).otherwise(n / (2 * counts[0.0])))
            lr = lr.setWeightCol("_w")
        model = lr.fit(VectorAssembler(inputCols=names, outputCol="features").transform(sample))
        return LinearModel(tuple(names), tuple(float(w) for w in model.coefficients.toArray()), float(model.intercept))
    finally:
        sample.unpersist()


def score_units(features: DataFrame, model: LinearModel) -> DataFrame:
    return features.withColumn("prob", model.probability())


def model_table(spark: SparkSession, model: LinearModel) -> DataFrame:
    """(feature, weight), the intercept among them."""
    return spark.createDataFrame([*zip(model.names, model.weights), ("(intercept)", model.intercept)], "feature string, weight double")


def save_model(model: LinearModel, spark: SparkSession, path: str) -> None:
    spark.createDataFrame([(json.dumps(asdict(model)),)], "value string").coalesce(1).write.text(path)


def load_model(spark: SparkSession, path: str) -> LinearModel:
    d = json.loads(spark.read.text(path).first()[0])
    return LinearModel(tuple(d["names"]), tuple(d["weights"]), d["intercept"])


def lr_gradient(features: DataFrame, model: LinearModel, label: str, reg: float = 0.0) -> DataFrame:
    """Mean loss and gradient of the objective at given weights, as one aggregation: (part, value)."""
    p = model.probability()
    z, y = model.margin(), F.col(label).cast("double")
    loss = F.avg(F.greatest(z, F.lit(0.0)) - z * y + F.log1p(F.exp(-F.abs(z))))
    parts = {"loss": loss, "d (intercept)": F.avg(p - y)}
    parts |= {f"d {n}": F.avg((p - y) * F.coalesce(F.col(n), F.lit(0.0))) + F.lit(reg * w) for n, w in zip(model.names, model.weights)}
    penalty = reg / 2 * sum(w * w for w in model.weights)
    row = features.agg(*[v.alias(f"v{i}") for i, v in enumerate(parts.values())])
    pairs = F.array(*[F.struct(F.lit(k).alias("part"), (F.col(f"v{i}") + F.lit(penalty if k == "loss" else 0.0)).alias("value")) for i, k in enumerate(parts)])
    return row.select(F.explode(pairs).alias("p")).select("p.part", "p.value")
