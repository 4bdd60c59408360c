"""Training draw and automatic labels."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tufilter.functions.text import hash_number

THRESHOLD = 0.9
DRAW = 1700  #: units of the training draw
DRAW_SHARE = 0.5  #: of all units, at most: the rest stays for evaluation where there are few


def draw_training(units: DataFrame, n: int = 1700, seed: int = 42, method: str = "bottom_k", total: int | None = None) -> DataFrame:
    """About (``bernoulli``, ``stratified``) or exactly (``bottom_k``) ``n`` units, by a seeded hash of tu_id.

    The draw is the same at any partitioning. ``bottom_k`` keeps the n smallest hashes with a take-ordered plan; where
    ``total`` is known, a hash filter first leaves a small multiple of n.
    """
    h = F.md5(F.concat(F.lit(f"{seed}:"), F.col("tu_id").cast("string")))
    number = hash_number(f"{seed}:", F.col("tu_id"))
    if method == "bottom_k":
        if total and total > 20 * n:
            units = units.filter(number < int((1 << 32) * min(1.0, 4.0 * n / total + 1e-6)))
        return units.withColumn("_h", h).orderBy("_h", "tu_id").limit(n).drop("_h")
    total = units.count() if total is None else total
    if method == "bernoulli":
        return units.filter(number < int((1 << 32) * min(1.0, n / max(total, 1))))
    if method == "stratified":
        bins = units.withColumn("_bin", F.least(F.floor(F.coalesce("align_score", F.lit(0.0)) * 10), F.lit(9)))
        sizes = {r[0]: r[1] for r in bins.groupBy("_bin").count().collect()}  # at most ten rows
        share = n / max(len(sizes), 1)
        keep = F.lit(False)
        for b, size in sorted(sizes.items()):
            keep = keep | ((F.col("_bin") == b) & (number < int((1 << 32) * min(1.0, share / size))))
        return bins.filter(keep).drop("_bin")
    raise ValueError(f"unknown method {method}")


def draw_size(units: int, n: int = DRAW, share: float = DRAW_SHARE) -> int:
    """Units to draw out of ``units``."""
    return max(1, min(n, int(units * share)))


def auto_label(units: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Units with a score, labelled 1 if the score is above the threshold (equal is not above), else 0."""
    return units.filter(F.col("align_score").isNotNull()).withColumn("auto_label", (F.col("align_score") > threshold).cast("int"))


def annotator_sweep(units: DataFrame, thresholds: list[float], gold: str = "gold_label") -> DataFrame:
    """Confusion counts of the annotator for each threshold; one aggregation over one pass."""
    marks = F.array(*[F.struct(F.lit(t).alias("threshold"), (F.col("align_score") > t).cast("int").alias("pred")) for t in thresholds])
    rows = units.filter(F.col("align_score").isNotNull() & F.col(gold).isNotNull()).select(F.col(gold).alias("gold"), F.explode(marks).alias("m"))
    cell = lambda g, p: F.count_if((F.col("gold") == g) & (F.col("m.pred") == p))
    return rows.groupBy(F.col("m.threshold").alias("threshold")).agg(cell(1, 1).alias("tp"), cell(0, 1).alias("fp"), cell(0, 0).alias("tn"), cell(1, 0).alias("fn"))
