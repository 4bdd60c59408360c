"""Accuracy measures: confusion, precision and recall of both classes, ranking quality, BLEU, purity, diversity."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tufilter.functions.text import letter_words, tokens, word_ngrams


def confusion(df: DataFrame, gold: str, pred: str) -> DataFrame:
    """One row: tp, fp, tn, fn over rows where both labels are known."""
    both = df.filter(F.col(gold).isNotNull() & F.col(pred).isNotNull())
    cell = lambda g, p: F.count_if((F.col(gold) == g) & (F.col(pred) == p))
    return both.agg(cell(1, 1).alias("tp"), cell(0, 1).alias("fp"), cell(0, 0).alias("tn"), cell(1, 0).alias("fn"))


def binary_measures(cells: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """Precision, recall and F1 of both classes, balanced accuracy, negative share; null where undefined."""
    tp, fp, tn, fn = (F.col(c).cast("double") for c in ("tp", "fp", "tn", "fn"))
    f1 = lambda p, r: F.try_divide(F.lit(2.0) * F.col(p) * F.col(r), F.col(p) + F.col(r))
    first = cells.select(
        *(keep or []),
        F.try_divide(tp, tp + fp).alias("precision_pos"), F.try_divide(tn, tn + fn).alias("precision_neg"),
        F.try_divide(tp, tp + fn).alias("recall_pos"), F.try_divide(tn, tn + fp).alias("recall_neg"),
        F.try_divide(tn + fp, tp + fp + tn + fn).alias("negative_share"),
    )
    return first.select(
        "*", f1("precision_pos", "recall_pos").alias("f1_pos"), f1("precision_neg", "recall_neg").alias("f1_neg"),
        ((F.col("recall_pos") + F.col("recall_neg")) / 2).alias("balanced_accuracy"),
    )


def class_share(df: DataFrame, label: str) -> DataFrame:
    return df.filter(F.col(label).isNotNull()).groupBy(label).agg(F.count("*").alias("n"))


def score_quality(df: DataFrame, gold: str, score: str, bins: int = 10_000) -> DataFrame:
    """ROC area from a histogram of scores (ties inside a bin count half), Brier score and correlation with the truth.

    The histogram has at most ``bins`` rows, so the running sum over it is small at any size.
    """
    known = df.filter(F.col(gold).isNotNull() & F.col(score).isNotNull())
    width = F.least(F.floor(F.col(score) * bins), F.lit(bins - 1))
    h = known.groupBy(width.alias("bin")).agg(F.count_if(F.col(gold) == 1).alias("p"), F.count_if(F.col(gold) == 0).alias("q"))
    below = F.coalesce(F.sum("q").over(Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    area = h.withColumn("wins", F.col("p") * (below + F.col("q") / 2)).agg(F.try_divide(F.sum("wins"), F.sum("p") * F.sum("q")).alias("auc"))
    other = known.agg(F.avg(F.pow(F.col(score) - F.col(gold), 2)).alias("brier"), F.corr(score, gold).alias("correlation"))
    return area.crossJoin(other)  # one row each


def calibration(df: DataFrame, gold: str, score: str, bins: int = 10) -> DataFrame:
    b = F.least(F.floor(F.col(score) * bins), F.lit(bins - 1)).cast("int")
    return df.filter(F.col(gold).isNotNull()).groupBy(b.alias("bin")).agg(F.count("*").alias("n"), F.avg(score).alias("mean_score"), F.avg(gold).alias("positive_share"))


def corpus_bleu(df: DataFrame, hypothesis: str, reference: str, keys: list[str], order: int = 4) -> DataFrame:
    """Corpus BLEU per group: clipped n-gram precision for n = 1..order, geometric mean, brevity penalty; 0 to 1.

    Clipping is done inside each row with higher-order functions; one aggregation per group.
    """
    both = df.select(*keys, tokens(hypothesis).alias("h"), tokens(reference).alias("r"))

    out = both.select(*keys, F.size("h").alias("hl"), F.size("r").alias("rl"), "h", "r")
    aggs = [F.sum("hl").alias("hl"), F.sum("rl").alias("rl")]
    times = lambda bag, v: F.size(F.filter(bag, lambda x: x == v))
    clip = lambda h, r: F.aggregate(F.array_distinct(h), F.lit(0), lambda acc, v: acc + F.least(times(h, v), times(r, v)))
    for n in range(1, order + 1):
        out = out.withColumns({f"hg{n}": word_ngrams(F.col("h"), n), f"rg{n}": word_ngrams(F.col("r"), n)})
        out = out.withColumn(f"m{n}", clip(F.col(f"hg{n}"), F.col(f"rg{n}")))
        aggs += [F.sum(f"m{n}").alias(f"m{n}"), F.sum(F.size(f"hg{n}")).alias(f"t{n}")]
    total = out.groupBy(*keys).agg(*aggs)
    logs = sum((F.log(F.col(f"m{n}") / F.col(f"t{n}")) for n in range(1, order + 1)), F.lit(0.0)) / order
    some = F.lit(True)
    for n in range(1, order + 1):
        some = some & (F.col(f"m{n}") > 0)
    penalty = F.when(F.col("hl") >= F.col("rl"), F.lit(1.0)).otherwise(F.exp(1 - F.col("rl") / F.col("hl")))
    return total.select(*keys, F.col("hl").alias("hyp_len"), F.col("rl").alias("ref_len"), F.when(some, penalty * F.exp(logs)).otherwise(F.lit(0.0)).alias("bleu"))


def purity(selected: DataFrame, gold: str = "gold_label") -> DataFrame:
    """One row: selected units, how many are good, and their share."""
    return selected.agg(F.count("*").alias("units"), F.count_if(F.col(gold) == 1).alias("good"), F.avg(F.col(gold).cast("double")).alias("purity"))


def subset_recall(selected: DataFrame, truth: DataFrame, key: str = "tu_id") -> DataFrame:
    """How much of the true units a subset has."""
    both = truth.select(key).join(selected.select(key).withColumn("s", F.lit(1)), key, "left")
    return both.agg(F.count("*").alias("good"), F.count("s").alias("found"), F.try_divide(F.count("s"), F.count("*")).alias("recall"))


def subset_jaccard(a: DataFrame, b: DataFrame, key: str = "tu_id") -> DataFrame:
    both = a.select(key).distinct().withColumn("a", F.lit(1)).join(b.select(key).distinct().withColumn("b", F.lit(1)), key, "full")
    return both.agg(F.try_divide(F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()), F.count("*")).alias("jaccard"))


def distinct_ngram_ratio(df: DataFrame, c: str, n: int = 2) -> DataFrame:
    """Distinct over all word n-grams of a column (a measure of diversity)."""
    w = letter_words(c)
    grams = df.select(w.alias("w")).filter(F.size("w") >= n).select(F.explode(word_ngrams(F.col("w"), n)).alias("g"))
    counted = grams.groupBy("g").agg(F.count("*").alias("n"))
    return counted.agg(F.count("*").alias("kinds"), F.coalesce(F.sum("n"), F.lit(0)).alias("total"), F.try_divide(F.count("*"), F.sum("n")).alias("ratio"))


def windows_of(df: DataFrame, keys: list[str], c: str, n: int) -> DataFrame:
    """(keys, gram): distinct word n-grams of a text."""
    w = letter_words(c)
    return df.select(*keys, w.alias("w")).filter(F.size("w") >= n).select(*keys, F.explode(F.array_distinct(word_ngrams(F.col("w"), n))).alias("gram"))


def known_passage_share(docs: DataFrame, passages: DataFrame, keys: list[str], group: str, n: int = 8) -> DataFrame:
    """Per group: documents, and how many share an n-word window with a known passage (semi join on the window)."""
    known = windows_of(passages, [], "text", n).distinct()
    hit = windows_of(docs, keys, "text", n).join(known, "gram", "left_semi").select(*keys).distinct().withColumn("hit", F.lit(1))
    return docs.join(hit, keys, "left").groupBy(group).agg(F.count("*").alias("docs"), F.count("hit").alias("with_passage"))
