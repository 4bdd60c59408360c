"""N-gram language models as tables, and perplexity of segments by equi joins.

Interpolated Kneser-Ney with one discount or with three (from counts of counts), and add-k and backoff baselines.
A sentence is its lower-cased letter, number and sign tokens between a start and an end mark; the start mark is never
predicted. Orders below the highest use continuation counts. Everything is aggregation and joins on the n-gram.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tufilter.functions.text import ratio, tokens, word_window
from tufilter.operators.langid import detect_by_stopwords
from tufilter.sources.tables import materialize

START, END, SEP = "<s>", "</s>", "\u0001"


def lm_corpus(docs: DataFrame, lang: str, exclude_sources: tuple[str, ...] = ("src0",)) -> DataFrame:
    """(doc_id, line, text): sentences of a language outside excluded sources whose detected language agrees."""
    kept = docs.filter((F.col("lang") == lang) & ~F.coalesce(F.col("source").isin(*exclude_sources), F.lit(False)))
    split = kept.select("doc_id", F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("line", "text"))
    return split.filter(detect_by_stopwords("text") == lang)


def ngrams(sentences: DataFrame, keys: list[str], order: int, c: str = "text", end: bool = True) -> DataFrame:
    """(keys, ctx, word): every predicted token with the order - 1 tokens before it (start marks fill up)."""
    marked = F.concat(F.array_repeat(F.lit(START), max(order - 1, 1)), tokens(c), F.array(F.lit(END)) if end else F.array().cast("array<string>"))
    pad = max(order - 1, 1)
    at = F.sequence(F.lit(pad), F.greatest(F.size("_t") - 1, F.lit(pad)))
    context = lambda i: word_window(F.col("_t"), i - (order - 1), order - 1, SEP) if order > 1 else F.lit("")
    pairs = F.transform(at, lambda i: F.struct(context(i).alias("ctx"), F.get(F.col("_t"), i).alias("word")))
    return sentences.select(*keys, marked.alias("_t")).filter(F.size("_t") > pad).select(*keys, F.explode(pairs).alias("p")).select(*keys, "p.ctx", "p.word")


def ngram_counts(sentences: DataFrame, order: int, c: str = "text", min_count: int = 1) -> DataFrame:
    """(ctx, word, n) of the highest order; partial and final aggregation."""
    return ngrams(sentences, [], order, c).groupBy("ctx", "word").agg(F.count("*").alias("n")).filter(F.col("n") >= min_count)


def _lower(counts: DataFrame) -> DataFrame:
    """Continuation counts: how many different tokens precede each shorter n-gram."""
    shorter = F.when(F.instr("ctx", SEP) > 0, F.regexp_replace("ctx", f"^[^{SEP}]*{SEP}", "")).otherwise(F.lit(""))
    return counts.select(shorter.alias("ctx"), "word").groupBy("ctx", "word").agg(F.count("*").alias("n"))


@dataclass
class NgramModel:
    """probs[i]: (ctx, word, p) and backoffs[i]: (ctx, g) of order i + 1; ``floor`` is the uniform probability."""

    probs: list[DataFrame]
    backoffs: list[DataFrame]
    floor: float


def train_kn(counts: DataFrame, order: int, discount: float = 0.75, modified: bool = False, tag: str = "lm") -> NgramModel:
    """Interpolated Kneser-Ney from the highest order's counts; ``modified`` takes three discounts per order."""
    tables = [materialize(counts, f"{tag}-{order}")]
    for n in range(order - 1, 0, -1):
        tables.insert(0, materialize(_lower(tables[0]), f"{tag}-{n}"))
    floor = 1.0 / (tables[0].count() + 1)  # the vocabulary, end mark included, and one unknown word
    probs: list[DataFrame] = []
    backoffs: list[DataFrame] = []
    for i, table in enumerate(tables):
        cut = _discounts(table) if modified else [discount] * 3
        d = F.when(F.col("n") == 1, cut[0]).when(F.col("n") == 2, cut[1]).otherwise(cut[2])
        held = table.withColumn("d", F.least(d, F.col("n").cast("double")))
        context = held.groupBy("ctx").agg(F.sum("n").alias("total"), F.sum("d").alias("mass"))
        g = materialize(context.select("ctx", "total", (F.col("mass") / F.col("total")).alias("g")), f"{tag}-g{i + 1}")
        joined = held.join(g, "ctx")
        if i == 0:
            lower = F.lit(floor)
        else:
            shorter = F.when(F.instr("ctx", SEP) > 0, F.regexp_replace("ctx", f"^[^{SEP}]*{SEP}", "")).otherwise(F.lit(""))
            below = probs[-1].select(F.col("ctx").alias("ctx_1"), F.col("word").alias("word_1"), F.col("p").alias("p_1"))
            joined = joined.withColumn("ctx_1", shorter).join(below.withColumnRenamed("word_1", "word"), ["ctx_1", "word"])
            lower = F.col("p_1")
        p = (F.col("n") - F.col("d")) / F.col("total") + F.col("g") * lower
        probs.append(materialize(joined.select("ctx", "word", p.alias("p")), f"{tag}-p{i + 1}"))
        backoffs.append(g.select("ctx", "g"))
    return NgramModel(probs, backoffs, floor)


def _discounts(table: DataFrame) -> list[float]:
    """Three discounts from the numbers of n-grams seen one to four times (a row of four numbers)."""
    return discounts_of(*table.agg(*[F.count_if(F.col("n") == k) for k in (1, 2, 3, 4)]).first())


def discounts_of(n1: int, n2: int, n3: int, n4: int) -> list[float]:
    y = n1 / (n1 + 2 * n2) if n1 + 2 * n2 else 0.5
    raw = [1 - 2 * y * (n2 / n1 if n1 else 0), 2 - 3 * y * (n3 / n2 if n2 else 0), 3 - 4 * y * (n4 / n3 if n3 else 0)]
    return [min(max(v, 0.0), k) for v, k in zip(raw, (1.0, 2.0, 3.0))]


def train_addk(counts: DataFrame, order: int, k: float = 0.1, tag: str = "addk") -> NgramModel:
    """Add-k baseline of one order: unseen words of a seen context share what smoothing leaves."""
    table = materialize(counts, tag)
    vocabulary = table.select("word").distinct().count() + 1
    context = materialize(table.groupBy("ctx").agg(F.sum("n").alias("total")), f"{tag}-ctx")
    p = table.join(context, "ctx").select("ctx", "word", ((F.col("n") + k) / (F.col("total") + k * vocabulary)).alias("p"))
    g = context.select("ctx", (F.lit(k * vocabulary) / (F.col("total") + k * vocabulary)).alias("g"))
    empty = table.sparkSession.createDataFrame([], "ctx string, word string, p double")
    none = table.sparkSession.createDataFrame([], "ctx string, g double")
    return NgramModel([empty] * (order - 1) + [materialize(p, f"{tag}-p")], [none] * (order - 1) + [materialize(g, f"{tag}-g")], 1.0 / vocabulary)


def train_backoff(counts: DataFrame, order: int, factor: float = 0.4, tag: str = "stupid") -> NgramModel:
    """Stupid-backoff baseline: relative frequency, else a factor times the shorter context's score (not normalised)."""
    tables = [materialize(counts, f"{tag}-{order}")]
    for n in range(order - 1, 0, -1):
        shorter = F.when(F.instr("ctx", SEP) > 0, F.regexp_replace("ctx", f"^[^{SEP}]*{SEP}", "")).otherwise(F.lit(""))
        tables.insert(0, materialize(tables[0].select(shorter.alias("ctx"), "word", "n").groupBy("ctx", "word").agg(F.sum("n").alias("n")), f"{tag}-{n}"))
    probs, backoffs = [], []
    for table in tables:
        total = table.groupBy("ctx").agg(F.sum("n").alias("total"))
        probs.append(table.join(total, "ctx").select("ctx", "word", (F.col("n") / F.col("total")).alias("p")))
        backoffs.append(total.select("ctx", F.lit(factor).alias("g")))
    return NgramModel(probs, backoffs, 1.0 / (tables[0].count() + 1))


def token_probabilities(sentences: DataFrame, keys: list[str], model: NgramModel, c: str = "text", end: bool = True) -> DataFrame:
    """(keys, ctx, word, n, p, known): probability of each distinct n-gram of each segment, and whether its word is known.

    From the uniform probability upwards: an order that has the n-gram gives its probability, an order that has only the
    context multiplies by the context's backoff mass, an order without the context changes nothing.
    """
    order = len(model.probs)
    rows = ngrams(sentences, keys, order, c, end).groupBy(*keys, "ctx", "word").agg(F.count("*").alias("n"))
    distinct = rows.select("ctx", "word").distinct()
    scored = distinct.withColumns({"p": F.lit(model.floor), "known": F.lit(False)})
    for i in range(order):
        # the last i tokens of the context
        short = F.lit("") if i == 0 else F.substring_index("ctx", SEP, -i)
        prob = model.probs[i].select(F.col("ctx").alias("_c"), F.col("word").alias("_w"), F.col("p").alias("_p"))
        mass = model.backoffs[i].select(F.col("ctx").alias("_d"), "g")
        scored = (
            scored.withColumn("_s", short)
            .join(prob, (F.col("_s") == F.col("_c")) & (F.col("word") == F.col("_w")), "left")
            .join(mass, F.col("_s") == F.col("_d"), "left")
            .select("ctx", "word", F.coalesce("_p", F.coalesce("g", F.lit(1.0)) * F.col("p")).alias("p"), (F.col("known") | F.col("_p").isNotNull()).alias("known"))
        )
    return rows.join(scored, ["ctx", "word"])


def perplexity(sentences: DataFrame, keys: list[str], model: NgramModel, c: str = "text", end: bool = True, unknown: str = "include") -> DataFrame:
    """(keys, n_tokens, log10_prob, ppl) of each segment: ten to the mean negative log10 probability.

    ``unknown="exclude"`` leaves out words that no order of the model has seen.

    N-grams are looked up once each for the whole batch; the join back to segments has one row for each distinct n-gram of a
    segment, and the engine splits what is skewed in it.
    """
    p = token_probabilities(sentences, keys, model, c, end)
    if unknown == "exclude":
        p = p.filter("known")
    summed = p.groupBy(*keys).agg(F.sum("n").cast("bigint").alias("n_tokens"), F.sum(F.col("n") * F.log10("p")).alias("log10_prob"))
    return summed.withColumn("ppl", F.pow(F.lit(10.0), -ratio(F.col("log10_prob"), F.col("n_tokens"))))
