"""Feature matrix of translation units, in fixed column order. Narrow, but for the perplexity look-up."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tufilter.functions.alignment import lang_match, length_score
from tufilter.functions.entities import COSINE_KINDS, KINDS, allcaps_word_ratio, bag_cosine, caps_word_ratio, entity_presence, extract_entities
from tufilter.operators.langid import detect_by_stopwords
from tufilter.operators.lm import NgramModel
from tufilter.operators.packedlm import PackedModel, perplexities


@dataclass(frozen=True)
class FeatureConfig:
    """Groups: presence, alignment, fluency. ``drop`` removes single features (ablations)."""

    groups: tuple[str, ...] = ("presence", "alignment")
    mode: str = "per_side"
    weighting: str = "count"
    empty: float = 0.0
    variant: str = "symmetric"
    unit: str = "chars"
    indicator: bool = False  #: adds a flag for units without a supplied score
    drop: tuple[str, ...] = ()


def feature_names(config: FeatureConfig = FeatureConfig()) -> list[str]:
    names: list[str] = []
    if "presence" in config.groups:
        names += [f"{s}_{k}" for k in KINDS for s in ("src", "tgt")] if config.mode == "per_side" else [f"has_{k}" for k in KINDS]
        names += [f"cos_{k}" for k in COSINE_KINDS] + ["caps_ratio", "allcaps_ratio"]
    if "alignment" in config.groups:
        names += ["lang_match", "length_score", "align_score"] + ["align_score_missing"] * config.indicator
    if "fluency" in config.groups:
        names += ["log_ppl_src", "log_ppl_tgt"]
    return [n for n in names if n not in config.drop]


def assemble_features(units: DataFrame, config: FeatureConfig = FeatureConfig(), lm_src: PackedModel | NgramModel | None = None, lm_tgt: PackedModel | NgramModel | None = None, beside: tuple[str, ...] = ()) -> DataFrame:
    """tu_id, the features, and the label columns that are there, and other columns of ``units`` named by ``beside``.

    Languages that are detected already (src_det, tgt_det) are used as they are, whatever the detector.
    lang_match is constant on units that passed the language rule; it is kept for fidelity and can be dropped. A null
    align_score is imputed as 0. Entity arrays are materialised once per side and kind before the cosines use them.
    """
    keep = [c for c in ("align_score", "gold_label", "auto_label") if c in units.columns]
    df = units
    if "presence" in config.groups:
        bags = {f"_{s}_{k}": extract_entities(s, k) for k in COSINE_KINDS for s in ("src", "tgt")}
        df = df.withColumns(bags)
        flags = [c for k in KINDS for c in entity_presence("src", "tgt", k, config.mode)]
        df = df.select("*", *flags, caps_word_ratio("src", "tgt").alias("caps_ratio"), allcaps_word_ratio("src", "tgt").alias("allcaps_ratio"))
        df = df.withColumns({f"cos_{k}": bag_cosine(F.col(f"_src_{k}"), F.col(f"_tgt_{k}"), config.weighting, config.empty) for k in COSINE_KINDS}).drop(*bags)
    if "alignment" in config.groups:
        df = df.withColumns({
            "lang_match": lang_match(*[v for s in ("src", "tgt") for v in (F.col(f"{s}_det") if f"{s}_det" in units.columns else detect_by_stopwords(s), F.col(f"{s}_lang"))]),
            "length_score": length_score("src", "tgt", config.variant, config.unit),
            "align_score_missing": F.col("align_score").isNull().cast("int"),
            "align_score": F.coalesce("align_score", F.lit(0.0)),
        })
    if "fluency" in config.groups:
        ppl = perplexities(units.select("tu_id", "src", "tgt"), ["tu_id"], {"src": lm_src, "tgt": lm_tgt})
        df = df.join(ppl, "tu_id", "left").withColumns({f"log_ppl_{side}": F.coalesce(F.log(f"ppl_{side}"), F.lit(0.0)) for side in ("src", "tgt")})
    names = feature_names(config)
    return df.select("tu_id", *[F.col(n).cast("double").alias(n) for n in names], *[c for c in keep if c not in names], *beside)
