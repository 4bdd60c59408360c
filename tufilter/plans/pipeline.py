"""The whole method: rules, automatic labels, classifier, re-ranking, diversity by cosine, subsets under two budgets."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tufilter.operators import annotate, classify, diversity, features, lm, packedlm, rerank, rules
from tufilter.operators.select import budget_levels
from tufilter.sources.tables import load_table, materialize


@dataclass(frozen=True)
class PipelineConfig:
    rules: rules.RuleConfig = rules.RuleConfig()
    features: features.FeatureConfig = field(default_factory=lambda: features.FeatureConfig(groups=("presence", "alignment", "fluency")))
    threshold: float = annotate.THRESHOLD
    draw: int = annotate.DRAW
    draw_share: float = annotate.DRAW_SHARE
    lm_order: int = 3
    lm_modified: bool = True
    diversity_tau: float | None = 0.9  #: cosine above which the lower-ranked of two units goes; None: equal pairs only
    diversity_method: str = "lsh"
    small: float = 0.01  #: budgets as shares of all source words
    large: float = 0.10


def diverse(ranked: DataFrame, tau: float | None, method: str = "lsh", score: str = "rank_score") -> DataFrame:
    """Ranked units (tu_id, src, tgt, ``score``) without the lower-ranked ones of equal or too close pairs."""
    distinct = materialize(diversity.dedupe_pairs(ranked, score), "distinct")
    if tau is None:
        return distinct
    vectors = unit_vectors(distinct)
    return diversity.diversify(distinct, vectors, tau, score=score, method=method)


def unit_vectors(units: DataFrame) -> DataFrame:
    """(tu_id, vec): hashed word counts of both sides of a unit."""
    return diversity.segment_vector(units.select("tu_id", F.concat_ws(" ", "src", "tgt").alias("_both")), "tu_id", "_both")


def language_model(docs: DataFrame, lang: str, config: PipelineConfig) -> packedlm.PackedModel | lm.NgramModel:
    sentences, tag = lm.lm_corpus(docs, lang), f"pipe-{lang}"
    if config.lm_order == 3:
        return packedlm.train(sentences, config.lm_modified, tag=tag)
    return lm.train_kn(lm.ngram_counts(sentences, config.lm_order), config.lm_order, modified=config.lm_modified, tag=tag)


def filter_units(units: DataFrame, docs: DataFrame, config: PipelineConfig = PipelineConfig()) -> DataFrame:
    """All units with score (-100 or the probability), rank_score and the two selection flags.

    Verdicts of all units are written narrow, texts and detected languages of survivors only. Features, training, scoring
    and re-ranking read the survivors; the verdicts are joined once, with scores and both flags.
    """
    ruled = rules.apply_rules(units, config.rules)
    marked = materialize(ruled.select("tu_id", "rule_reason", "gold_label", F.col("src_words").cast("bigint").alias("words")), "verdicts")
    passed = materialize(ruled.filter("passed").select(*units.columns, F.col("src_words").cast("bigint").alias("words"), "src_det", "tgt_det"), "survivors")
    models = [language_model(docs, lang, config) for lang in config.rules.langs]
    matrix = materialize(features.assemble_features(passed, config.features, *models), "matrix")
    sample = annotate.auto_label(annotate.draw_training(matrix, annotate.draw_size(matrix.count(), config.draw, config.draw_share)), config.threshold)
    model = classify.train_classifier(sample, features.feature_names(config.features))
    prob = classify.score_units(matrix, model).select("tu_id", "prob")
    ranked = materialize(rerank.rerank(passed.join(prob, "tu_id")).select("tu_id", "src", "tgt", "words", "prob", "rank_score"), "ranked")
    pool = materialize(diverse(ranked, config.diversity_tau, config.diversity_method).select("tu_id", F.col("rank_score").alias("score"), "words"), "pool")
    total = int(marked.agg(F.sum("words")).first()[0] or 0)
    small, large = int(total * config.small), int(total * config.large)
    levels = budget_levels(pool, [small, large]).select("tu_id", "level")
    found = ranked.select("tu_id", "prob", "rank_score").join(levels, "tu_id", "left")
    out = marked.select("tu_id", "rule_reason", "gold_label").join(found, "tu_id", "left")
    flag = lambda b: F.coalesce((F.col("level") <= int(sorted([small, large]).index(b))).cast("int"), F.lit(0))
    return out.select(
        "tu_id", "rule_reason", "gold_label", "prob", F.coalesce("prob", F.lit(rules.REJECTED)).alias("score"), F.coalesce("rank_score", F.lit(rules.REJECTED)).alias("rank_score"),
        flag(small).alias("selected_small"), flag(large).alias("selected_large"),
    )


def run_pipeline(spark: SparkSession, sf_dir: str, config: PipelineConfig = PipelineConfig()) -> DataFrame:
    from tufilter.sources.fixtures import tu_mix

    return filter_units(tu_mix(spark, sf_dir), load_table(spark, sf_dir, "documents"), config)
