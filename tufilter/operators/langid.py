"""Language detection of segments: function-word voting and character n-gram naive Bayes.

Both are published methods that fill in for an off-the-shelf detector.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tufilter.functions.text import bind, letter_words
from tufilter.sources.tables import materialize

# fixed values: frequent function words of each language, in natural order
STOPWORDS = {
    "de": "der die und das den dem ein eine ist nicht mit von für auf zu im sich des auch als".split(),
    "en": "the of and to in a is that for it was on are be with as by this from at".split(),
    "es": "el la de que y en los del se las por un para con no una su al lo es".split(),
    "fr": "le la les de et un une des en est que dans pour qui sur pas par au avec du".split(),
}
UNDECIDED = "und"


def stopword_votes(words: Column) -> list[tuple[str, Column]]:
    """Function words of each language in an array of lower-cased words."""
    among = lambda ws: lambda w: w.isin(*ws)
    return [(lang, F.size(F.filter(words, among(ws)))) for lang, ws in sorted(STOPWORDS.items())]


def detect_by_stopwords(c: Column | str, max_chars: int | None = None) -> Column:
    """The language with most function words; ties go to the one that sorts first, no votes give ``und``.

    ``max_chars`` looks at the beginning of a text only, if that is wanted.
    """
    seen = c if max_chars is None else F.substring(F.col(c) if isinstance(c, str) else c, 1, max_chars)
    best = bind(letter_words(seen), lambda ws: F.array_min(F.array(*[F.struct((-v).alias("neg"), F.lit(lang).alias("lang")) for lang, v in stopword_votes(ws)])))
    return bind(best, lambda b: F.when(b["neg"] < 0, b["lang"]).otherwise(F.lit(UNDECIDED)))


def language_ok(src_det: Column, tgt_det: Column, src_lang: str = "en", tgt_lang: str = "de") -> Column:
    return F.coalesce((src_det == src_lang) & (tgt_det == tgt_lang), F.lit(False))


def grams(df: DataFrame, keys: list[str], c: str, sizes: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """(keys, gram, n): character n-grams of each lower-cased word with a blank on either side.

    Words are counted first, so a word that a text or a language repeats is cut into n-grams once.
    """
    words = df.select(*keys, F.explode(letter_words(c)).alias("_w")).groupBy(*keys, "_w").agg(F.count("*").alias("_n"))
    padded = F.concat(F.lit(" "), F.col("_w"), F.lit(" "))
    cut = lambda n: F.transform(F.sequence(F.lit(1), F.greatest(F.length(padded) - n + 1, F.lit(1))), lambda i: F.substring(padded, i, F.lit(n)))
    rows = words.select(*keys, "_n", F.explode(F.concat(*[cut(n) for n in sizes])).alias("gram"))
    return rows.groupBy(*keys, "gram").agg(F.sum("_n").alias("n"))


def train_langid(docs: DataFrame, sizes: tuple[int, ...] = (1, 2, 3), alpha: float = 0.5) -> DataFrame:
    """(lang, gram, logp) with add-``alpha`` smoothing over the grams that any language has; grams unseen in a language
    are given by the row with gram null."""
    counted = materialize(grams(docs.filter(F.col("lang").isNotNull()), ["lang"], "text", sizes), "grams")  # read three times
    kinds = counted.agg(F.countDistinct("gram").alias("v"))
    total = counted.groupBy("lang").agg(F.sum("n").alias("total")).crossJoin(F.broadcast(kinds))  # one row
    floor = F.col("total") + F.lit(alpha) * F.col("v")
    seen = counted.join(F.broadcast(total), "lang").select("lang", "gram", F.log((F.col("n") + alpha) / floor).alias("logp"))
    return seen.unionByName(total.select("lang", F.lit(None).cast("string").alias("gram"), F.log(F.lit(alpha) / floor).alias("logp")))


BROADCAST_GRAMS = 500_000  #: n-grams and languages of a model that is broadcast, at most; a larger one is joined
SLICE_WORDS = 200_000  #: words that a Python worker looks up at once
REMEMBER = 300_000  #: words that a task remembers


def _floors(model: DataFrame) -> DataFrame:
    return model.filter("gram is null").select("lang", F.col("logp").alias("floor"))


def _gains(model: DataFrame) -> DataFrame:
    """What each language gains on each of its n-grams over an unseen one."""
    known = model.filter("gram is not null").join(F.broadcast(_floors(model)), "lang")
    return known.select("lang", "gram", (F.col("logp") - F.col("floor")).alias("gain"))


def with_sums(df: DataFrame, texts: dict[str, str], model: DataFrame, sizes: tuple[int, ...] = (1, 2, 3)) -> tuple[DataFrame, list[tuple[str, float]]] | None:
    """``df`` with, for each name of ``texts`` (name: text column), an array: how many n-grams of the text any language has,
    then what each language gains on them. Languages are given in that order, with their floors. None for a model of more
    than ``BROADCAST_GRAMS`` rows.

    Narrow: n-grams are added up once for each word that a task remembers, and no n-gram is shuffled.
    """
    if model.count() > BROADCAST_GRAMS:
        return None
    floors = sorted((r.lang, r.floor) for r in _floors(model).collect())  # a row for each language
    place = {lang: i + 1 for i, (lang, _) in enumerate(floors)}
    worth: dict[str, list[float]] = {}
    for r in _gains(model).toLocalIterator():
        worth.setdefault(r.gram, [1.0] + [0.0] * len(floors))[place[r.lang]] = r.gain
    shared = df.sparkSession.sparkContext.broadcast((list(worth), np.array(list(worth.values()), dtype=np.float64).reshape(len(worth), len(floors) + 1)))
    kept, names = df.columns, list(texts)

    def run(batches):
        order, value = shared.value
        at = {g: i for i, g in enumerate(order)}
        width = value.shape[1]

        known: dict[str, int] = {}
        store = np.zeros((0, width))

        def of_words(words: list[str]) -> np.ndarray:
            nonlocal store
            new = [w for w in words if w not in known]
            if len(known) + len(new) > REMEMBER:
                known.clear()
                store, new = store[:0], words
            found, owner = [], []
            for k, w in enumerate(new):
                padded = f" {w} "
                own = [at[g] for n in sizes for g in (padded[i : i + n] for i in range(max(len(padded) - n + 1, 1))) if g in at]
                found += own
                owner += [k] * len(own)
            rows, owners = value[np.array(found, dtype=np.int64)], np.array(owner, dtype=np.int64)
            made = np.column_stack([np.bincount(owners, weights=rows[:, k], minlength=len(new)) for k in range(width)])
            known.update(zip(new, range(len(store), len(store) + len(new))))
            store = np.vstack([store, made])
            return store[np.fromiter(map(known.__getitem__, words), dtype=np.int64, count=len(words))]

        def sums(column: pa.ListArray) -> pa.ListArray:
            coded = column.flatten().dictionary_encode()
            each = of_words(coded.dictionary.to_pylist())
            row = np.repeat(np.arange(len(column)), np.diff(np.asarray(column.offsets)))
            out = np.zeros((len(column), width))
            if len(row):
                code = np.asarray(coded.indices)
                for k in range(width):
                    out[:, k] = np.bincount(row, weights=each[code, k], minlength=len(column))
            return pa.ListArray.from_arrays(pa.array(np.arange(len(column) + 1, dtype=np.int32) * width), pa.array(out.ravel()))

        for batch in batches:
            if not len(batch):
                continue
            words = sum(np.diff(np.asarray(batch.column(len(kept) + k).offsets)).astype(np.int64) for k in range(len(names)))
            cuts = np.flatnonzero(np.diff(np.cumsum(words) // SLICE_WORDS)) + 1
            for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), len(batch)]):
                part = batch.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([*part.columns[: len(kept)], *[sums(c) for c in part.columns[len(kept) :]]], [*kept, *names])

    schema = T.StructType([*df.schema.fields, *[T.StructField(n, T.ArrayType(T.DoubleType())) for n in names]])
    cut = df.select(*kept, *[letter_words(c).alias(n) for n, c in texts.items()])
    return cut.mapInArrow(run, schema), floors


def _best(sums: Column, floors: list[tuple[str, float]]) -> Column:
    """The best language (ties: the one that sorts first) and its negated score; null without known n-grams."""
    # sum over grams = floor for each known gram, plus what each language gains on it
    each = [F.struct((-F.round(sums[0] * F.lit(f) + sums[i + 1], 6)).alias("neg"), F.lit(lang).alias("lang")) for i, (lang, f) in enumerate(floors)]
    return F.when(sums[0] > 0, F.array_min(F.array(*each))) if each else F.lit(None).cast("struct<neg:double,lang:string>")


def detect_language(df: DataFrame, key: str, c: str, model: DataFrame, sizes: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """(key, lang_pred, score): the language with the highest log-likelihood of the text's n-grams that any language has.

    Rows that repeat a key count as one text. Texts without letters are ``und``. What is shuffled is a few numbers of each
    text; with a model that is too large to broadcast it is each distinct n-gram of a text.
    """
    narrow = with_sums(df.select(key, c), {"_sums": c}, model, sizes)
    if narrow is None:
        best = _detect_by_joins(df, key, c, model, sizes)
    else:
        found, floors = narrow
        added = found.groupBy(key).agg(F.array(*[F.sum(F.col("_sums")[i]) for i in range(len(floors) + 1)]).alias("s"))
        best = added.select(key, _best(F.col("s"), floors).alias("b"))
    return df.select(key).join(best, key, "left").select(key, F.coalesce("b.lang", F.lit(UNDECIDED)).alias("lang_pred"), (-F.col("b.neg")).alias("score"))


def _detect_by_joins(df: DataFrame, key: str, c: str, model: DataFrame, sizes: tuple[int, ...]) -> DataFrame:
    """(key, b): n-grams are counted per text first, so a text sends each distinct n-gram once."""
    counted = grams(df, [key], c, sizes)
    floors, gain = _floors(model), _gains(model)
    known = counted.join(gain.select("gram").distinct(), "gram").groupBy(key).agg(F.sum("n").alias("m"))
    gained = counted.join(gain, "gram").groupBy(key, "lang").agg(F.sum(F.col("n") * F.col("gain")).alias("g"))
    each = known.crossJoin(F.broadcast(floors)).join(gained, [key, "lang"], "left")  # floors: one row per language
    scored = each.select(key, "lang", (F.col("m") * F.col("floor") + F.coalesce("g", F.lit(0.0))).alias("s"))
    return scored.groupBy(key).agg(F.min(F.struct((-F.round("s", 6)).alias("neg"), "lang")).alias("b"))


def with_detected(units: DataFrame, model: DataFrame, sizes: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """``units`` with src_det and tgt_det by the trained n-gram detector, for rules and features that are told so. Narrow,
    unless the model is too large to broadcast."""
    narrow = with_sums(units, {"_src_sums": "src", "_tgt_sums": "tgt"}, model, sizes)
    if narrow is not None:
        found, floors = narrow
        return found.select(*units.columns, *[F.coalesce(_best(F.col(f"_{s}_sums"), floors)["lang"], F.lit(UNDECIDED)).alias(f"{s}_det") for s in ("src", "tgt")])
    out = units
    for side in ("src", "tgt"):
        found = detect_language(units.select("tu_id", side), "tu_id", side, model, sizes)
        out = out.join(found.select("tu_id", F.col("lang_pred").alias(f"{side}_det")), "tu_id", "left")
    return out


def langid_report(found: DataFrame, truth: str, pred: str, langs: list[str]) -> DataFrame:
    """Confusion table: one row per true language, one column per prediction."""
    return found.groupBy(F.col(truth).alias("truth")).pivot(pred, [*langs, UNDECIDED]).count().na.fill(0)
