"""Filtering rules: word counts, languages and length score; rejected units score -100."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tufilter.functions.alignment import length_score, length_score_ok
from tufilter.functions.text import word_count
from tufilter.operators.langid import detect_by_stopwords, language_ok

REJECTED = -100.0


@dataclass(frozen=True)
class RuleConfig:
    min_words: int = 10
    lo: float = -4.0
    hi: float = 4.0
    langs: tuple[str, str] = ("en", "de")
    tokenizer: str = "whitespace"
    variant: str = "symmetric"
    unit: str = "chars"
    enabled: tuple[str, ...] = ("words", "length", "language")


def min_words_ok(src: Column | str, tgt: Column | str, n: int = 10, tokenizer: str = "whitespace") -> Column:
    return (word_count(src, tokenizer) >= n) & (word_count(tgt, tokenizer) >= n)


def apply_rules(units: DataFrame, config: RuleConfig = RuleConfig(), detected: bool = False) -> DataFrame:
    """Units with word counts, length score, detected languages, ``rule_reason`` (null if kept), ``passed`` and ``score``.

    Cheap rules come first; languages are detected only for units that the cheap rules keep, unless ``detected`` says
    that src_det and tgt_det are there already. Null or empty segments have no words and are rejected. Narrow.
    """
    on = set(config.enabled)
    counted = units.withColumns(
        {"src_words": word_count("src", config.tokenizer), "tgt_words": word_count("tgt", config.tokenizer), "length_score": length_score("src", "tgt", config.variant, config.unit)}
    )
    words = (F.col("src_words") >= config.min_words) & (F.col("tgt_words") >= config.min_words) if "words" in on else F.lit(True)
    length = length_score_ok(F.col("length_score"), config.lo, config.hi) if "length" in on else F.lit(True)
    staged = counted.withColumn("_cheap", F.when(~words, F.lit("words")).when(~length, F.lit("length")))
    if not detected:
        staged = staged.withColumns({f"{s}_det": F.when(F.col("_cheap").isNull(), detect_by_stopwords(s)) for s in ("src", "tgt")})
    language = language_ok(F.col("src_det"), F.col("tgt_det"), *config.langs) if "language" in on else F.lit(True)
    reason = F.coalesce(F.col("_cheap"), F.when(~language, F.lit("language")))
    return (
        staged.withColumn("rule_reason", reason)
        .withColumn("passed", F.col("rule_reason").isNull())
        .withColumn("score", F.when(~F.col("passed"), F.lit(REJECTED)))
        .drop("_cheap")
    )


def survivors(units: DataFrame, config: RuleConfig = RuleConfig()) -> DataFrame:
    return apply_rules(units, config).filter("passed").select(*units.columns)


def rule_reason(units: DataFrame, config: RuleConfig = RuleConfig()) -> DataFrame:
    return apply_rules(units, config).select("tu_id", "rule_reason")


def rule_funnel(units: DataFrame, config: RuleConfig = RuleConfig()) -> DataFrame:
    """Units and words of both sides before the rules and after each of them; one aggregation."""
    ruled = apply_rules(units, config)
    stages = {"0 all": F.lit(True)}
    kept = [("1 words", ["words"]), ("2 length", ["words", "length"]), ("3 language", ["words", "length", "language"])]
    for name, out in kept:
        stages[name] = ~F.coalesce(F.col("rule_reason").isin(*out), F.lit(False))
    marks = F.array(*[F.struct(F.lit(n).alias("stage"), c.alias("inside")) for n, c in stages.items()])
    rows = ruled.select("src_words", "tgt_words", F.explode(marks).alias("m"))
    inside = lambda v: F.coalesce(F.sum(F.when(F.col("m.inside"), v)), F.lit(0)).cast("bigint")
    return rows.groupBy(F.col("m.stage").alias("stage")).agg(
        inside(F.lit(1)).alias("units"), inside(F.col("src_words")).alias("src_words"), inside(F.col("tgt_words")).alias("tgt_words")
    )
