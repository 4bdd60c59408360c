"""Translation units made from the given tables.

The tables hold no real translations. Noisy units pair independent lines; planted units are made with a pseudo-lexicon
that pairs the n-th most frequent German word with the n-th most frequent English one, so their truth is known.
Every fixture has the unit schema: tu_id, src, tgt, src_lang, tgt_lang, align_score, origin, gold_label.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tufilter.functions.text import LETTER_RUN, TOKEN, extract_all, hash_number, letter_words, ratio, text
from tufilter.sources.tables import give_back, load_table, materialize, numbered_by_id, ordinal

UNIT = (
    T.StructType()
    .add("tu_id", "long").add("src", "string").add("tgt", "string").add("src_lang", "string").add("tgt_lang", "string").add("align_score", "double")
    .add("origin", T.StructType().add("src_doc", "long").add("tgt_doc", "long").add("line", "integer")).add("gold_label", "integer")
)
LINES_PER_DOC = 10_000_000  #: unit ids are document id times this plus the line
NOISE_LEVELS = [0, 5, 10, 20, 40]  #: percent of replaced words
BLEND = (0.7, 0.2, 0.1)  #: weights of word overlap, length agreement and number agreement


def lines(docs: DataFrame, lang: str) -> DataFrame:
    """(doc_id, line, seg): position-numbered lines of the documents of a language."""
    own = docs.filter(F.col("lang") == lang)
    return own.select("doc_id", F.posexplode(F.split(text("text"), "\n")).alias("at", "seg")).select("doc_id", (F.col("at") + 1).alias("line"), "seg")


def _unit(df: DataFrame) -> DataFrame:
    return df.select(*[F.col(f.name).cast(f.dataType).alias(f.name) for f in UNIT])


def tu_line(spark: SparkSession, sf_dir: str, src_lang: str = "en", tgt_lang: str = "de") -> DataFrame:
    """Line i of source document k with line i of target document ((k - 1) mod targets) + 1."""
    docs = load_table(spark, sf_dir, "documents")
    side = lambda lang, doc, seg: numbered_by_id(docs.filter(F.col("lang") == lang).select("doc_id", "text"), "doc_id", "k").select("k", F.col("doc_id").alias(doc), F.split(text("text"), "\n").alias(seg))
    src, tgt = side(src_lang, "src_doc", "srcs"), side(tgt_lang, "tgt_doc", "tgts")
    n = docs.filter(F.col("lang") == tgt_lang).agg(F.count("*").alias("n_tgt"))
    left = src.crossJoin(F.broadcast(n)).filter("n_tgt > 0").withColumn("k", F.pmod(F.col("k") - 1, F.col("n_tgt")) + 1)  # one row on the right
    # whole documents meet once; their lines are paired in place, as far as both have lines
    both = F.zip_with("srcs", "tgts", lambda a, b: F.struct(a.alias("src"), b.alias("tgt")))
    met = left.join(tgt, "k").select("src_doc", "tgt_doc", F.posexplode(both).alias("at", "p")).filter(F.col("p.src").isNotNull() & F.col("p.tgt").isNotNull())
    pairs = met.select("src_doc", "tgt_doc", (F.col("at") + 1).alias("line"), "p.src", "p.tgt")
    return _unit(
        pairs.select(
            (F.col("src_doc") * LINES_PER_DOC + F.col("line")).alias("tu_id"), "src", "tgt", F.lit(src_lang).alias("src_lang"), F.lit(tgt_lang).alias("tgt_lang"),
            F.lit(None).alias("align_score"), F.struct("src_doc", "tgt_doc", "line").alias("origin"), F.lit(None).alias("gold_label"),
        )
    )


def tu_doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The k-th English document with the k-th German one."""
    docs = load_table(spark, sf_dir, "documents")
    side = lambda lang, seg, doc: ordinal(docs.filter(F.col("lang") == lang).select("doc_id", "text"), ["doc_id"], [F.floor(F.col("doc_id") / 4096)], "k").select("k", F.col("doc_id").alias(doc), F.col("text").alias(seg))
    pairs = side("en", "src", "src_doc").join(side("de", "tgt", "tgt_doc"), "k")
    return _unit(
        pairs.select(
            F.col("src_doc").alias("tu_id"), "src", "tgt", F.lit("en").alias("src_lang"), F.lit("de").alias("tgt_lang"), F.lit(None).alias("align_score"),
            F.struct("src_doc", "tgt_doc", F.lit(0).alias("line")).alias("origin"), F.lit(None).alias("gold_label"),
        )
    )


def tu_conv(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user turn with the assistant turn that follows it: same language on both sides."""
    from pyspark.sql import Window

    follows = Window.partitionBy("conv_id").orderBy("turn")
    turns = load_table(spark, sf_dir, "conversations").withColumn("next_role", F.lead("role").over(follows)).withColumn("next_text", F.lead("text").over(follows))
    pairs = turns.filter("role = 'user' and next_role = 'assistant'")
    return _unit(
        pairs.select(
            (F.col("conv_id") * LINES_PER_DOC + F.col("turn")).alias("tu_id"), F.col("text").alias("src"), F.col("next_text").alias("tgt"), F.lit("en").alias("src_lang"), F.lit("de").alias("tgt_lang"),
            F.lit(None).alias("align_score"), F.struct(F.col("conv_id").alias("src_doc"), F.col("conv_id").alias("tgt_doc"), F.col("turn").alias("line")).alias("origin"), F.lit(None).alias("gold_label"),
        )
    )


def tu_page(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A page with the page whose id is one higher; text is url, blank, html."""
    pages = load_table(spark, sf_dir, "pages").select("page_id", F.concat(text("url"), F.lit(" "), text("html")).alias("t"))
    pairs = pages.select(F.col("page_id").alias("src_doc"), F.col("t").alias("src")).join(
        pages.select((F.col("page_id") - 1).alias("src_doc"), F.col("page_id").alias("tgt_doc"), F.col("t").alias("tgt")), "src_doc"
    )
    return _unit(
        pairs.select(
            F.col("src_doc").alias("tu_id"), "src", "tgt", F.lit("en").alias("src_lang"), F.lit("de").alias("tgt_lang"), F.lit(None).alias("align_score"),
            F.struct("src_doc", "tgt_doc", F.lit(0).alias("line")).alias("origin"), F.lit(None).alias("gold_label"),
        )
    )


def rank_lexicon(docs: DataFrame, src_lang: str = "en", tgt_lang: str = "de") -> DataFrame:
    """(r, src_word, tgt_word): words of equal frequency rank, ties by word. Ranks come from bucket offsets."""
    words = docs.filter(F.col("lang").isin(src_lang, tgt_lang)).select("lang", F.explode(letter_words("text")).alias("word"))
    counted = materialize(words.groupBy("lang", "word").agg(F.count("*").alias("n")), "word-counts")
    ranked = ordinal(counted, ["-n", "word"], [-F.col("n"), F.substring("word", 1, 3)], "r", within=["lang"])
    side = lambda lang, name: ranked.filter(F.col("lang") == lang).select("r", F.col("word").alias(name))
    return side(src_lang, "src_word").join(side(tgt_lang, "tgt_word"), "r")


def learn_lexicon(units: DataFrame, min_count: int = 3, salts: int = 8) -> DataFrame:
    """(src_word, tgt_word, n): for each source word the target word it most often shares a unit with.

    Learned from units whose lengths agree closely. Words of fewer than ``min_count`` units cannot be in a pair of that
    many and go first; the pairs of a unit are dealt to ``salts`` groups by target word, so a long unit is split.
    """
    from tufilter.functions.alignment import length_score

    close = units.filter(F.abs(length_score("src", "tgt")) <= 1.0)

    def side(c: str, word: str) -> DataFrame:
        words = close.select("tu_id", F.explode(F.array_distinct(letter_words(c))).alias(word))
        often = words.groupBy(word).agg(F.count("*").alias("_n")).filter(F.col("_n") >= min_count)
        return words.join(often.select(word), word, "left_semi")

    src = side("src", "src_word").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    tgt = side("tgt", "tgt_word").withColumn("salt", F.pmod(F.xxhash64("tgt_word"), F.lit(salts)).cast("int"))
    counted = src.join(tgt, ["tu_id", "salt"]).groupBy("src_word", "tgt_word").agg(F.count("*").alias("n")).filter(F.col("n") >= min_count)
    total = counted.groupBy("tgt_word").agg(F.sum("n").alias("all"))
    rated = counted.join(total, "tgt_word").withColumn("dice", F.round(F.col("n") / F.sqrt(F.col("all")), 9))
    best = rated.groupBy("src_word").agg(F.max(F.struct("dice", "n", "tgt_word")).alias("b"))
    return best.select("src_word", F.col("b.tgt_word").alias("tgt_word"), F.col("b.n").alias("n"))


BROADCAST_WORDS = 4_000_000  #: words of a lexicon that are packed and broadcast, at most


@dataclass
class Packed:
    """A lexicon as sorted arrays of 64-bit word hashes. ``ranked`` has the place of each rank if ranks run from 1 on."""

    src: np.ndarray  #: hashes of source words, sorted
    partner: np.ndarray  #: place in ``tgt`` of each source word's partner
    tgt: np.ndarray  #: hashes of target words, sorted
    tgt_words: pa.Array  #: target words in the order of ``tgt``
    src_words: pa.Array  #: the source word of each of ``tgt_words``
    ranked: np.ndarray | None

    def targets(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return _places(self.tgt, keys)


def _places(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of ``keys`` in a sorted table, and whether they are there; each distinct key is looked up once."""
    if not len(table):
        return np.zeros(len(keys), dtype=np.int64), np.zeros(len(keys), dtype=bool)
    distinct, back = np.unique(keys, return_inverse=True)
    at = np.minimum(np.searchsorted(table, distinct), len(table) - 1)
    return at[back], (table[at] == distinct)[back]


@dataclass
class Shared:
    """A packed lexicon that tasks see. The driver keeps no copy, so what it asks is noted here."""

    packed: Broadcast  #: Packed
    is_ranked: bool


def pack(lexicon: DataFrame) -> Shared | None:
    """Broadcast of a lexicon as ``Packed``; None if it is larger than ``BROADCAST_WORDS``, or if a word or hash repeats."""
    if lexicon.count() > BROADCAST_WORDS:
        return None
    made = _packed(lexicon)
    shared = made and Shared(lexicon.sparkSession.sparkContext.broadcast(made), made.ranked is not None)
    del made
    give_back()
    return shared


def _packed(lexicon: DataFrame) -> Packed | None:
    rank = F.col("r") if "r" in lexicon.columns else F.lit(None)
    rows = lexicon.select(rank.cast("long").alias("r"), "src_word", "tgt_word", F.xxhash64("src_word").alias("s"), F.xxhash64("tgt_word").alias("t")).toArrow()
    r, s, t = rows["r"], np.asarray(rows["s"]), np.asarray(rows["t"])
    by_src, by_tgt = np.argsort(s), np.argsort(t)
    src, tgt = s[by_src], t[by_tgt]
    if (src[1:] == src[:-1]).any() or (tgt[1:] == tgt[:-1]).any():
        return None
    place = np.empty(len(t), dtype=np.int64)
    place[by_tgt] = np.arange(len(t))
    one = lambda c: pa.concat_arrays(c.take(pa.array(by_tgt)).chunks) if len(t) else pa.array([], pa.string())
    ranked = None
    if not r.null_count:
        order = np.argsort(np.asarray(r, dtype=np.int64))
        ranked = place[order] if (np.asarray(r, dtype=np.int64)[order] == np.arange(1, len(t) + 1)).all() else None
    return Packed(src, place[by_src], tgt, one(rows["tgt_word"]), one(rows["src_word"]), ranked)


def planted(docs: DataFrame, lexicon: DataFrame, shared: Shared | None = None) -> DataFrame:
    """(doc_id, line, tgt, clean_src, src, level): each German line with its word-by-word source, clean and noisy.

    Narrow where the lexicon can be packed; tokens are looked up beside their line and never shuffled.
    """
    de = lines(docs, "de").select("doc_id", "line", F.col("seg").alias("tgt")).filter(F.col("doc_id").isNotNull())
    level = F.element_at(F.array(*[F.lit(v) for v in NOISE_LEVELS]), (hash_number("lvl:", F.col("doc_id"), ":", F.col("line")) % len(NOISE_LEVELS) + 1).cast("int"))
    shared = shared or pack(lexicon)
    if shared is None or not shared.is_ranked:
        return _planted_by_joins(de, lexicon, level)
    packed = shared.packed
    is_word = lambda t: t.rlike(rf"^(?:{LETTER_RUN})$")
    cut = de.withColumn("level", level).withColumn("tokens", extract_all("tgt", TOKEN)).filter(F.size("tokens") > 0)
    plain = F.transform("tokens", lambda t: F.when(is_word(t), F.lower(t)).otherwise(t))
    keys = F.transform("tokens", lambda t: F.when(is_word(t), F.xxhash64(F.lower(t))))

    @F.arrow_udf("struct<clean_src: string, src: string>")
    def plant(unit: pa.Array, level: pa.Array, plain: pa.Array, keys: pa.Array) -> pa.Array:
        return _plant(packed.value, unit, level, plain, keys)

    made = cut.withColumn("s", plant(F.concat("doc_id", F.lit(":"), "line"), "level", plain, keys))
    return made.select("doc_id", "line", "tgt", "s.clean_src", "s.src", "level")


def _plant(lexicon: Packed, unit: pa.Array, level: pa.Array, plain: pa.Array, keys: pa.Array) -> pa.Array:
    """Clean and noisy source lines of the tokens ``plain`` (words in lower case; ``keys``: their hashes, null if no word)."""
    sizes = np.diff(np.asarray(plain.offsets))
    tokens, key = plain.flatten(), keys.flatten()
    word = np.asarray(pc.is_valid(key))
    at, found = lexicon.targets(np.asarray(pc.fill_null(key, 0), dtype=np.int64))
    found &= word
    same = pc.equal(lexicon.tgt_words.take(pa.array(at)), tokens)
    known = pa.array(found & np.asarray(pc.fill_null(same, False))) if len(lexicon.tgt_words) else pa.array(np.zeros(len(tokens), dtype=bool))
    clean = pc.if_else(known, lexicon.src_words.take(pa.array(at)), tokens)
    other = np.full(len(tokens), -1, dtype=np.int64)
    n, start = len(lexicon.ranked), 0
    for u, most, size in zip(unit.to_pylist(), level.to_pylist(), sizes.tolist()):
        if most:
            for i in np.flatnonzero(word[start : start + size]).tolist():
                place = f"{u}:{i}".encode()
                if int.from_bytes(hashlib.md5(b"tok:" + place).digest()[:4], "big") % 100 < most:
                    other[start + i] = int.from_bytes(hashlib.md5(b"rep:" + place).digest()[:4], "big") % n if n else -1
        start += size
    hit = other >= 0
    noisy = pc.if_else(pa.array(hit), lexicon.src_words.take(pa.array(lexicon.ranked[np.where(hit, other, 0)])), clean) if n else clean
    offsets = pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32))
    joined = [pc.binary_join(pa.ListArray.from_arrays(offsets, c), " ") for c in (clean, noisy)]
    return pa.StructArray.from_arrays(joined, ["clean_src", "src"])


def _planted_by_joins(de: DataFrame, lexicon: DataFrame, level) -> DataFrame:
    words = de.select("doc_id", "line", F.posexplode(extract_all("tgt", TOKEN)).alias("at", "token")).withColumn("tgt_word", F.lower("token"))
    size = lexicon.agg(F.count("*").alias("n_words"))
    place = [F.col("doc_id"), ":", F.col("line"), ":", F.col("at")]
    is_word = F.col("token").rlike(rf"^(?:{LETTER_RUN})$")
    mapped = (
        words.join(lexicon.select("tgt_word", "src_word"), "tgt_word", "left")
        .crossJoin(F.broadcast(size))  # one row on the right
        .withColumn("level", level)
        .withColumn("clean", F.when(is_word, F.coalesce("src_word", "tgt_word")).otherwise(F.col("token")))
        .withColumn("hit", is_word & (hash_number("tok:", *place) % 100 < F.col("level")))
        .withColumn("r", F.when(F.col("hit") & (F.col("n_words") > 0), F.pmod(hash_number("rep:", *place), F.col("n_words")) + 1))
        .join(lexicon.select("r", F.col("src_word").alias("other")), "r", "left")
        .withColumn("noisy", F.when(F.col("hit"), F.coalesce("other", "clean")).otherwise(F.col("clean")))
    )
    in_order = lambda c: F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("at", c))), lambda s: s[c]), " ")
    sides = mapped.groupBy("doc_id", "line", "level").agg(in_order("clean").alias("clean_src"), in_order("noisy").alias("src"))
    return de.join(sides, ["doc_id", "line"])


def with_partners(words: DataFrame, lexicon: DataFrame) -> DataFrame:
    """``words`` (with src_word) joined with the lexicon's tgt_word. The lexicon is broadcast if it is small enough; of a
    larger one the words that are frequent in ``words`` are, so no frequent word is one key of a shuffle."""
    pairs = lexicon.select("src_word", "tgt_word")
    if pairs.count() <= BROADCAST_WORDS:
        return words.join(F.broadcast(pairs), "src_word")
    top = words.groupBy("src_word").agg(F.sum("a").alias("_n")).orderBy(F.desc("_n"), "src_word").limit(BROADCAST_WORDS // 10)
    hot = materialize(pairs.join(top.select("src_word"), "src_word"), "hot-words")
    rest = words.join(F.broadcast(hot.select("src_word").distinct()), "src_word", "left_anti").join(pairs, "src_word")
    return words.join(F.broadcast(hot), "src_word").unionByName(rest)


def overlap_parts(units: DataFrame, lexicon: DataFrame) -> DataFrame:
    """(tu_id, n_src, n_tgt, src_known, tgt_known): letter words of each side and how many have a partner opposite."""
    return _with_overlap(units.select("tu_id", "src", "tgt"), lexicon).select("tu_id", "n_src", "n_tgt", "src_known", "tgt_known")


def _with_overlap(units: DataFrame, lexicon: DataFrame, shared: Shared | None = None) -> DataFrame:
    """``units`` with the columns of ``overlap_parts``. Narrow where the lexicon can be packed (words are equal if their
    64-bit hashes are); of others a unit's distinct words are counted, and partners found by an equi join on unit and word.
    """
    shared = shared or pack(lexicon)
    if shared is not None:
        packed = shared.packed
        hashes = lambda c: F.transform(letter_words(c), lambda w: F.xxhash64(w))

        @F.arrow_udf("struct<n_src: int, n_tgt: int, src_known: bigint, tgt_known: bigint>")
        def overlap(src: pa.Array, tgt: pa.Array) -> pa.Array:
            return _overlap(packed.value, src, tgt)

        return units.withColumn("_o", overlap(hashes("src"), hashes("tgt"))).select(*units.columns, "_o.*")
    side = lambda c, word, n: units.select("tu_id", F.explode(letter_words(c)).alias(word)).groupBy("tu_id", word).agg(F.count("*").alias(n))
    met = with_partners(side("src", "src_word", "a"), lexicon).join(side("tgt", "tgt_word", "b"), ["tu_id", "tgt_word"])
    known = met.groupBy("tu_id").agg(F.sum("a").alias("src_known"), F.sum("b").alias("tgt_known"))
    sizes = units.select("*", F.size(letter_words("src")).alias("n_src"), F.size(letter_words("tgt")).alias("n_tgt"))
    return sizes.join(known, "tu_id", "left").na.fill(0, ["src_known", "tgt_known"])


def _overlap(lexicon: Packed, src: pa.Array, tgt: pa.Array) -> pa.Array:
    """Sizes and known words of units, given the hashes of their words."""
    sizes, rows, found = [], [], []
    for side in (src, tgt):
        sizes.append(np.diff(np.asarray(side.offsets)))
        rows.append(np.repeat(np.arange(len(side), dtype=np.int64), sizes[-1]))
    for side, row, table, partner in ((src, rows[0], lexicon.src, lexicon.partner), (tgt, rows[1], lexicon.tgt, None)):
        at, there = _places(table, np.asarray(side.flatten(), dtype=np.int64))
        place = at[there] if partner is None else partner[at[there]]
        found.append(row[there] * max(1, len(lexicon.tgt)) + place)
    # a partner stands for one word of each side, so known words are those whose unit and partner both sides have
    known = [np.bincount(a[np.isin(a, b)] // max(1, len(lexicon.tgt)), minlength=len(src)) for a, b in (found, found[::-1])]
    columns = [pa.array(sizes[0], pa.int32()), pa.array(sizes[1], pa.int32()), *[pa.array(k, pa.int64()) for k in known]]
    return pa.StructArray.from_arrays(columns, ["n_src", "n_tgt", "src_known", "tgt_known"])


def surrogate_align_score(units: DataFrame, lexicon: DataFrame, weights: tuple[float, float, float] = BLEND) -> DataFrame:
    """(tu_id, overlap, align_score): a stand-in for the score that an aligner would supply, from 0 to 1.

    Word overlap is the number of source words whose partner stands in the target over the larger number of words; it is
    blended with agreement of lengths and of numbers.
    """
    return _scored(units.select("tu_id", "src", "tgt"), lexicon, weights).select("tu_id", "overlap", "align_score")


def _scored(units: DataFrame, lexicon: DataFrame, weights: tuple[float, float, float] = BLEND, shared: Shared | None = None) -> DataFrame:
    """``units`` with overlap and align_score."""
    numbers = lambda c: F.array_sort(extract_all(c, r"[0-9]+"))
    lengths = F.lit(1.0) - ratio(F.abs(F.length(text("src")) - F.length(text("tgt"))), F.greatest(F.length(text("src")), F.length(text("tgt"))))
    same_numbers = (numbers("src") == numbers("tgt")).cast("double")
    overlap = ratio(F.col("src_known"), F.greatest("n_src", "n_tgt"))
    score = F.lit(weights[0]) * F.col("overlap") + F.lit(weights[1]) * lengths + F.lit(weights[2]) * same_numbers
    return _with_overlap(units, lexicon, shared).withColumn("overlap", overlap).withColumn("align_score", score).select(*[c for c in units.columns if c != "align_score"], "overlap", "align_score")


#: kinds of planted units by a hash: mostly noisy plants, some cut to half a source, some with sides swapped
CUT, SWAPPED = 7, 8


def tu_mix(spark: SparkSession, sf_dir: str, max_good_noise: int = 10) -> DataFrame:
    """Planted units of all noise levels, cut and swapped ones, wrong-language units and noisy lines, with scores and truth.

    Written to scratch once per call, since most workloads read it several times.
    """
    docs = load_table(spark, sf_dir, "documents")
    lexicon = materialize(rank_lexicon(docs), "lexicon")
    shared = pack(lexicon)  # once for planting and scoring
    plants = planted(docs, lexicon, shared).withColumn("kind", hash_number("knd:", F.col("doc_id"), ":", F.col("line")) % 9)
    parts = F.split("src", " ")
    half = F.array_join(F.slice(parts, F.lit(1), F.greatest(F.lit(1), F.floor(F.size(parts) / 2).cast("int"))), " ")
    src = F.when(F.col("kind") == CUT, half).when(F.col("kind") == SWAPPED, F.col("tgt")).otherwise(F.col("src"))
    tgt = F.when(F.col("kind") == SWAPPED, F.col("src")).otherwise(F.col("tgt"))
    base = (F.col("doc_id") * LINES_PER_DOC + F.col("line")) * 4
    plant_units = plants.select(
        base.alias("tu_id"), src.alias("src"), tgt.alias("tgt"), F.lit("en").alias("src_lang"), F.lit("de").alias("tgt_lang"), F.lit(None).alias("align_score"),
        F.struct(F.lit(None).cast("bigint").alias("src_doc"), F.col("doc_id").alias("tgt_doc"), F.col("line").alias("line")).alias("origin"),
        ((F.col("kind") < CUT) & (F.col("level") <= max_good_noise)).cast("int").alias("gold_label"),
    )
    noisy = tu_line(spark, sf_dir).withColumn("tu_id", F.col("tu_id") * 4 + 1).withColumn("gold_label", F.lit(0))
    wrong = tu_line(spark, sf_dir, "en", "fr").withColumn("tu_id", F.col("tu_id") * 4 + 2).withColumn("gold_label", F.lit(0)).withColumn("tgt_lang", F.lit("de"))
    units = _unit(plant_units).unionByName(_unit(noisy)).unionByName(_unit(wrong)).drop("align_score")
    return materialize(_unit(_scored(units, lexicon, shared=shared)), "mix-scored")
