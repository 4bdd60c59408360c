"""Re-scoring rules over the classifier's probability.

The rules of the reference are missing from our copy. The mechanism is generic; the default rules are our own
illustrations and do not claim to be the reference's.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tufilter.functions.text import extract_all, ratio, text


@dataclass(frozen=True)
class RerankRule:
    name: str
    condition: Column
    action: str  # multiply, add, set, cap
    value: float


def apply_rule(score: Column, rule: RerankRule) -> Column:
    v = F.lit(rule.value)
    new = {"multiply": score * v, "add": score + v, "set": v, "cap": F.least(score, v)}[rule.action]
    return F.when(F.coalesce(rule.condition, F.lit(False)), new).otherwise(score)


def default_rerank_rules(ppl_cap: float | None = None, passage_flag: str | None = None) -> list[RerankRule]:
    """Our rules: a side without letters, equal sides, other numbers, extreme length ratio, and optional caps."""
    no_letters = ~text("src").rlike(r"\p{L}") | ~text("tgt").rlike(r"\p{L}")
    numbers = lambda c: F.array_sort(extract_all(c, r"[0-9]+"))
    a, b = F.length(text("src")), F.length(text("tgt"))
    rules = [
        RerankRule("no letters", no_letters, "set", 0.0),
        RerankRule("equal sides", text("src") == text("tgt"), "set", 0.0),
        RerankRule("other numbers", numbers("src") != numbers("tgt"), "multiply", 0.5),
        RerankRule("length ratio", ratio(F.greatest(a, b), F.least(a, b), 1e9) > 2.0, "multiply", 0.7),
    ]
    if ppl_cap is not None:
        rules.append(RerankRule("perplexity", F.greatest("ppl_src", "ppl_tgt") > ppl_cap, "cap", 0.5))
    if passage_flag is not None:
        rules.append(RerankRule("known passage", F.col(passage_flag), "multiply", 0.5))
    return rules


def rerank(df: DataFrame, rules: list[RerankRule] | None = None, score: str = "prob", into: str = "rank_score") -> DataFrame:
    """``df`` with the re-scored value; rules apply in order. Narrow."""
    out = F.col(score)
    for rule in default_rerank_rules() if rules is None else rules:
        out = apply_rule(out, rule)
    return df.withColumn(into, out)
