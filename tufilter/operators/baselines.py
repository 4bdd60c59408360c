"""Rankings that the full pipeline is compared with. Each gives a score column where higher is better."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tufilter.functions.alignment import length_score
from tufilter.functions.text import hash_number


def rank_random(seed: int = 7) -> Column:
    return hash_number(f"rnd{seed}:", F.col("tu_id")) / F.lit(float(1 << 32))


def rank_rules_only() -> Column:
    """Units that passed the rules, in hash order."""
    return F.when(F.col("passed"), rank_random(42)).otherwise(F.lit(-100.0))


def rank_align_score() -> Column:
    return F.coalesce("align_score", F.lit(0.0))


def rank_length_score() -> Column:
    return -length_score("src", "tgt", absolute=True)


def rank_perplexity(log_ppl_src: str = "log_ppl_src", log_ppl_tgt: str = "log_ppl_tgt") -> Column:
    return -(F.col(log_ppl_src) + F.col(log_ppl_tgt))


def rank_probability() -> Column:
    """The classifier's probability without re-ranking and diversity."""
    return F.when(F.col("passed"), F.col("prob")).otherwise(F.lit(-100.0))


def all_rankings() -> dict[str, Column]:
    """Baselines that need no trained model."""
    return {
        "align_score": rank_align_score(),
        "length_score": rank_length_score(),
        "random_all": rank_random(),
        "random_passed": F.when(F.col("passed"), rank_random()).otherwise(F.lit(-100.0)),
        "rules_only": rank_rules_only(),
        "rules_align": F.when(F.col("passed"), rank_align_score()).otherwise(F.lit(-100.0)),
    }


def stack_rankings(df: DataFrame, rankings: dict[str, Column]) -> DataFrame:
    pairs = F.array(*[F.struct(F.lit(n).alias("method"), c.cast("double").alias("rank_score")) for n, c in rankings.items()])
    return df.withColumn("_p", F.explode(pairs)).select(*df.columns, "_p.method", "_p.rank_score")
