"""Toxicity by a subsequence string kernel, a support vector machine and Nyström landmarks.

The kernel compares words by the letter triples they contain in order, gaps allowed: a triple that spans s letters has
weight decay^s, so an insult with inserted letters keeps most of its triples. Nyström features of a word are its kernel
values to landmark words times the inverse root of the landmarks' kernel matrix. The squared-hinge support vector
machine on them is trained on the sentences of labelled documents: a sentence scores as its worst word, and as a toxic
document does not say which of its sentences are meant, those that score positive stand for it, at least the one that
scores worst (multiple instances). The words of harmless documents are negative. Training and choice of the worst sentences alternate. Which words of toxic
documents can be meant at first, and the landmarks, come from evidence: words of more toxic documents than chance gives
(a likelihood ratio test with a bounded share of false discoveries), where a word counts no more documents than different
words that it follows, so copies of one text count once. A document scores as its worst sentences (the two highest
margins), and a logistic calibration on whole training documents makes that a probability.

A kernel value to a landmark is a product of two explicit triple vectors, so the trained sum over landmarks is one
weight per triple. Scoring sums these weights over a word's triples, which is the same number without looking at the
landmarks one by one.

Words: split at white space, lower-cased, look-alike digits and signs inside words turned to letters, everything else
but letters removed, so dotted or starred words close up; runs of at least three single letters are also read as one word. Words
longer than ``window`` letters are read in overlapping windows. Whole texts are scored in one narrow pass. Fitting uses
whole texts of a bounded sample of rows; words are counted and documents scored on the executors, and the driver gets
bounded tables of words.

Nulls and edge cases: a null or empty text, or one without words, has no evidence and gets the calibrated score of the
weakest word; without toxic labels every score is 0; with toxic labels only, or no landmarks found, every score is the
training share of toxic documents; repeated rows repeat; an empty table gives an empty result.
"""

from __future__ import annotations

import re
import unicodedata
from collections import Counter, defaultdict
from dataclasses import dataclass
from heapq import nlargest
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tufilter.llm.common import checked_broadcast, fit_logistic, map_arrow, sigmoid
from tufilter.llm.quality import HOLD_MODULUS, HOLD_REMAINDER, labelled_sample, train_share

# fixed values: signs that stand for letters inside words
LOOK_ALIKE = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s"})
_SENTENCE = re.compile(r"(?<=[.!?])\s+|\n+")
_OTHER = re.compile(r"[\W\d_]+")
_EDGES = "$@!?.,;:*&%#|\"'()[]{}<>-_"
LOWEST = -1.5


@dataclass(frozen=True)
class KernelConfig:
    per_class: int = 2000  #: labelled documents drawn for each class
    landmarks: int = 160  #: words with most evidence; each of at least five letters brings two gapped forms
    suspects: int = 4_000  #: words with evidence that can stand for a toxic document, at most
    false_share: float = 0.05  #: of suspects that chance alone would bring, at most
    max_harmless_rate: float = 0.1  #: of a suspect's rate in toxic documents
    letters: int = 48  #: most frequent letters of the sample have a number of their own
    other_letters: int = 16  #: numbers for all others, by a hash
    decay: float = 0.6
    window: int = 24
    negatives: int = 8_000
    harmless_words: int = 200_000  #: words of harmless sentences that are looked at
    mining_rounds: int = 3  #: each adds the harmless words that the machine finds most toxic
    ridge: float = 1e-5


class TripleSpace:
    """Explicit features of the kernel: letter triples of a word, weighted by the letters they span."""

    def __init__(self, letters: str, decay: float, others: int = 1):
        self.letters, self.decay = letters, decay
        self.size = len(letters) + others
        self.code = (len(letters) + np.arange(0x110000) * 40503 // 64 % others).astype(np.int16)
        for i, c in enumerate(letters):
            self.code[ord(c)] = i
        self._places: dict[int, tuple[np.ndarray, ...]] = {}

    @property
    def n(self) -> int:
        return self.size**3

    def places(self, length: int):
        if length not in self._places:
            ijk = np.array(list(combinations(range(length), 3)), dtype=np.int64)
            self._places[length] = (ijk[:, 0], ijk[:, 1], ijk[:, 2], self.decay ** (ijk[:, 2] - ijk[:, 0] - 2.0))
        return self._places[length]

    def triples(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Triple numbers (words x triples) and their weights, for words of one length of at least 3."""
        c = self.code[np.frombuffer("".join(words).encode("utf-32-le"), dtype=np.uint32)].reshape(len(words), -1).astype(np.int64)
        i, j, k, weight = self.places(c.shape[1])
        return (c[:, i] * self.size + c[:, j]) * self.size + c[:, k], weight

    def lengths(self, t: np.ndarray, weight: np.ndarray) -> np.ndarray:
        """Length of each word's feature vector; equal triples add up before they are squared."""
        order = np.argsort(t, axis=1)
        sorted_t = np.take_along_axis(t, order, axis=1)
        first = np.ones(t.shape, dtype=bool)
        first[:, 1:] = sorted_t[:, 1:] != sorted_t[:, :-1]
        begin = np.flatnonzero(first.ravel())
        summed = np.add.reduceat(weight[order].ravel(), begin)
        return np.sqrt(np.bincount(begin // t.shape[1], weights=summed**2, minlength=len(t)))

    def vector(self, word: str) -> np.ndarray:
        out = np.zeros(self.n)
        if len(word) >= 3:
            t, w = self.triples([word])
            np.add.at(out, t[0], w)
            out /= np.sqrt((out**2).sum())
        return out

    def products(self, words: list[str], weights: np.ndarray) -> np.ndarray:
        """Products of the words' unit vectors with one vector, or with the columns of a matrix; NaN under 3 letters."""
        out = np.full((len(words), *weights.shape[1:]), np.nan)
        by_size: dict[int, list[int]] = defaultdict(list)
        for at, w in enumerate(words):
            if len(w) >= 3:
                by_size[len(w)].append(at)
        width = weights.shape[1] if weights.ndim > 1 else 1
        for size, at in by_size.items():
            step = max(1, 2_000_000 // (len(self.places(size)[0]) * width))
            for start in range(0, len(at), step):
                part = at[start : start + step]
                t, w = self.triples([words[p] for p in part])
                value = weights[t] @ w if width == 1 and weights.ndim == 1 else np.einsum("ntm,t->nm", weights[t], w)
                length = self.lengths(t, w)
                out[part] = value / (length if weights.ndim == 1 else length[:, None])
        return out


@dataclass
class ToxicityModel:
    config: KernelConfig
    letters: str
    weights: np.ndarray  # one per letter triple
    bias: float
    calibration: np.ndarray
    constant: float | None = None

    @property
    def nbytes(self) -> int:
        return self.weights.nbytes + 1000


def fold(token: str) -> str:
    """The letters of a lower-cased token; look-alikes count only between real letters."""
    if token.isalpha():
        return token
    token = token.strip(_EDGES)
    if any(c.isalpha() for c in token):
        return _OTHER.sub("", token.translate(LOOK_ALIKE))
    return ""


def spelled_out(tokens: list[str]) -> list[str]:
    """Words from runs of at least three single letters."""
    out, run, last = [], [], -2
    for i, t in enumerate(tokens):
        if len(t) <= 2 and len(w := fold(t)) == 1:
            if i != last + 1:
                run = []
            run.append(w)
            last = i
            if len(run) >= 3:
                if len(run) > 3:
                    out.pop()
                out.append("".join(run))
    return out


def sentence_words(text: str) -> list[str]:
    tokens = unicodedata.normalize("NFC", text.lower()).split()
    return [w for w in map(fold, tokens) if w] + spelled_out(tokens)


def windows(word: str, width: int) -> list[str]:
    if len(word) <= width:
        return [word]
    return [word[i : i + width] for i in range(0, len(word) - width // 2, width // 2)]


class Scorer:
    def __init__(self, model: ToxicityModel, keep_tokens: int = 200_000):
        self.model, self.keep = model, keep_tokens
        self.known: dict[str, float] = {}
        self.space = TripleSpace(model.letters, model.config.decay, model.config.other_letters)

    def margins(self, tokens: list[str]) -> np.ndarray:
        parts = [windows(fold(t), self.model.config.window) for t in tokens]
        flat = [p for ps in parts for p in ps]
        score = np.nan_to_num(self.space.products(flat, self.model.weights) + self.model.bias, nan=LOWEST)
        first = np.cumsum([0, *map(len, parts)])[:-1]
        return np.maximum.reduceat(score, first) if len(parts) else np.zeros(0)

    def worst(self, texts: list[str | None]) -> np.ndarray:
        """The highest margin of any word of each text (LOWEST without words), and the second highest if it is positive."""
        per_text: list[set[str]] = []
        for t in texts:
            t = (t or "").lower()
            if not t.isascii() and not unicodedata.is_normalized("NFC", t):
                t = unicodedata.normalize("NFC", t)
            tokens = t.split()
            words = set(tokens)
            words.update(spelled_out(tokens))
            per_text.append(words)
        if len(self.known) > self.keep:
            self.known.clear()
        fresh = list(set().union(*per_text).difference(self.known)) if per_text else []
        self.known.update(zip(fresh, self.margins(fresh).tolist()))
        get = self.known.__getitem__
        pairs = [(nlargest(2, map(get, ws)) + [LOWEST, LOWEST])[:2] for ws in per_text]
        # a second word can only add evidence: below the border it counts as none
        return np.maximum(np.array(pairs, dtype=np.float64).reshape(len(texts), 2), [LOWEST, 0.0])

    def __call__(self, texts: list[str | None]) -> np.ndarray:
        if self.model.constant is not None:
            return np.full(len(texts), self.model.constant)
        return sigmoid(evidence_of(self.worst(texts)) @ self.model.calibration[:-1] + self.model.calibration[-1])


def evidence_of(worst: np.ndarray) -> np.ndarray:
    """What the calibration sees: the highest margin below and above the border, and the second highest."""
    first, second = worst[:, 0], worst[:, 1]
    return np.column_stack([np.minimum(first, 0.0), np.maximum(first, 0.0), second])


def word_evidence(sample: DataFrame, config: KernelConfig) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Words of the sample's sentences, and how many toxic and how many harmless documents have them, but no more than
    the words they follow there. The ``harmless_words`` words of most documents."""

    def make():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            rows: list[tuple[int, str, str, int]] = []
            for y, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                pairs = dict.fromkeys((w, b) for s in _SENTENCE.split(text) for words in [sentence_words(s)] for b, w in zip(["", *words], words) if len(w) >= 3)
                seen: set[str] = set()
                for w, b in pairs:
                    rows.append((y, w, b, int(w not in seen)))
                    seen.add(w)
            label, word, before, new = zip(*rows) if rows else ((), (), (), ())
            return pa.RecordBatch.from_arrays([pa.array(label, pa.int32()), pa.array(word, pa.string()), pa.array(before, pa.string()), pa.array(new, pa.int32())], ["y", "word", "before", "new"])

        return each

    pairs = map_arrow(sample.select("y", "text"), make, "y int, word string, before string, new int", "text").groupBy("y", "word", "before").agg(F.sum("new").alias("docs"))
    each_class = pairs.groupBy("y", "word").agg(F.least(F.count("*"), F.sum("docs")).alias("n"))
    number = lambda y: F.sum(F.when(F.col("y") == y, F.col("n")).otherwise(0))
    counted = each_class.groupBy("word").agg(number(1).alias("t"), number(0).alias("h"))
    table = counted.orderBy(F.desc(F.col("t") + F.col("h")), "word").limit(config.harmless_words).toArrow()
    return table["word"].to_pylist(), np.asarray(table["t"].combine_chunks(), dtype=float), np.asarray(table["h"].combine_chunks(), dtype=float)


def likelihood_ratio(t: np.ndarray, h: np.ndarray, toxic: int, harmless: int) -> np.ndarray:
    """Signed evidence that a word belongs to toxic documents: twice the log likelihood ratio of its two rates."""
    n, share = t + h, toxic / (toxic + harmless)
    part = lambda x, e: np.where(x > 0, x * np.log(np.maximum(x, 1e-9) / np.maximum(e, 1e-9)), 0.0)
    return np.sign(t - n * share) * 2.0 * (part(t, n * share) + part(h, n * (1.0 - share)))


def choose_suspects(words: list[str], t: np.ndarray, h: np.ndarray, toxic: int, harmless: int, config: KernelConfig) -> list[str]:
    """Words with evidence, most first, as many as hold at most ``false_share`` words that chance explains.

    Half the evidence bounds the log probability of as many toxic documents by chance; the step-up rule for false
    discoveries over all words says how many are taken.
    """
    evidence = likelihood_ratio(t, h, toxic, harmless)
    clean = (h / harmless <= config.max_harmless_rate * t / toxic) & np.array([len(w) <= config.window for w in words], dtype=bool)
    found = np.flatnonzero((evidence > 0) & clean)
    found = found[np.lexsort((np.array(words, dtype=object)[found], -evidence[found]))]
    good = np.flatnonzero(np.exp(-evidence[found] / 2.0) <= config.false_share * np.arange(1, len(found) + 1) / max(len(words), 1))
    return [words[i] for i in found[: good[-1] + 1 if len(good) else 0][: config.suspects]]


def suspects_of(sample: DataFrame, suspects: list[str]) -> list[list[int]]:
    """Numbers of the suspects that each toxic document of the sample has, for documents that have any."""
    shared = checked_broadcast(sample.sparkSession, {w: i for i, w in enumerate(suspects)}, 64 * len(suspects), "the suspects")

    def make():
        number = shared.value

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [sorted({number[w] for s in _SENTENCE.split(t) for w in sentence_words(s) if w in number}) for t in batch.column(0).to_pylist()]
            return pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.int32()))], ["found"])

        return each

    return sorted(r.found for r in map_arrow(sample.filter("y = 1").select("text"), make, "found array<int>", "text").collect() if r.found)


def fit_toxicity(docs: DataFrame, labels: DataFrame, config: KernelConfig = KernelConfig()) -> ToxicityModel:
    share = train_share(labels, "toxic")
    prior = 0.0 if share is None else share
    flat = lambda p: ToxicityModel(config, "", np.zeros(1), 0.0, np.zeros(4), p)
    sample = labelled_sample(docs, labels, "toxic", config.per_class)
    sizes = {r.y: r["count"] for r in sample.groupBy("y").count().collect()}
    if len(sizes) < 2:
        return flat(prior)
    words, t, h = word_evidence(sample, config)
    suspects = choose_suspects(words, t, h, sizes[1], sizes[0], config)
    harmless = [p for w, n in zip(words, h) if n for p in windows(w, config.window)]
    if not suspects or not harmless:
        return flat(prior)
    landmarks = suspects[: config.landmarks]
    often = Counter(c for w in suspects + harmless for c in w)
    letters = "".join(sorted(c for c, _ in sorted(often.items(), key=lambda v: (-v[1], v[0]))[: config.letters]))
    space = TripleSpace(letters, config.decay, config.other_letters)
    # an insult with a letter inserted in the middle, or doubled there, is a landmark and an example of its own
    gapped = lambda ws: [w[: len(w) // 2] + c + w[len(w) // 2 :] for w in ws if len(w) >= 5 for c in ("x", w[len(w) // 2])]
    basis = [*landmarks, *dict.fromkeys(gapped(landmarks))]
    columns = np.stack([space.vector(w).astype(np.float32) for w in basis], axis=1)
    values, vectors = np.linalg.eigh(columns.T @ columns)
    root = (vectors[:, values > 1e-4] / np.sqrt(values[values > 1e-4])).astype(np.float32)

    def features(words: list[str]) -> np.ndarray:
        """Nyström features: kernel values to the landmarks times the inverse root of their kernel matrix."""
        return np.nan_to_num(space.products(words, columns)) @ root

    # harmless words most like landmarks are the hard cases; a spread of the others joins them
    near = np.nan_to_num(space.products(harmless, columns[:, : len(landmarks)].sum(axis=1)))
    order = np.argsort(-near, kind="stable")
    hard = order[: config.negatives // 2]
    rest = order[config.negatives // 2 :][:: max(1, (len(order) - len(hard)) // max(1, config.negatives // 2))]
    chosen = np.zeros(len(harmless), dtype=bool)
    chosen[hard] = chosen[rest] = True
    bags = suspects_of(sample, suspects)
    worst = {i for bag in bags for i in bag}
    for turn in range(config.mining_rounds + 1):
        meant = [suspects[i] for i in sorted(worst)]
        positives = [*meant, *dict.fromkeys(gapped(meant))]
        good, bad = features(positives), features([harmless[i] for i in np.flatnonzero(chosen)])
        w = fit_svm(np.vstack([good, bad]), np.r_[np.ones(len(good)), -np.ones(len(bad))], config.ridge)
        model = ToxicityModel(config, letters, columns @ (root @ w[:-1].astype(np.float32)), float(w[-1]), np.zeros(4))
        if turn < config.mining_rounds:
            margin = np.nan_to_num(space.products(harmless, model.weights) + model.bias, nan=LOWEST)
            margin[chosen] = LOWEST
            top = np.argsort(-margin, kind="stable")[: config.negatives // 4]
            chosen[top[margin[top] > -1]] = True
            mine = np.nan_to_num(space.products(suspects, model.weights) + model.bias, nan=LOWEST)
            worst = {max(bag, key=lambda i: (mine[i], -i)) for bag in bags} | {i for bag in bags for i in bag if mine[i] > 0}
    # calibrate on whole documents
    rows = sorted(_worst_of(sample, model))
    truth, margins = np.array([r[0] for r in rows], dtype=float), np.array([r[1:] for r in rows])
    seen = evidence_of(margins)
    model.calibration = fit_logistic(seen, truth, ridge=1e-5)
    if model.calibration[:-1].min() < 0:  # a higher margin never makes a document less toxic
        w, b = fit_logistic(seen.sum(axis=1, keepdims=True), truth, ridge=1e-5)
        model.calibration = np.array([max(w, 0.0)] * seen.shape[1] + [b])
    if 0 < prior < 1:
        model.calibration[-1] += np.log(prior / (1 - prior)) - np.log(truth.mean() / (1 - truth.mean()))
    return model


def _worst_of(sample: DataFrame, model: ToxicityModel) -> list[tuple[int, float, float]]:
    """(label, highest margin, second highest) of the sample's documents."""
    shared = checked_broadcast(sample.sparkSession, model, model.nbytes, "the toxicity model")

    def make():
        score = Scorer(shared.value)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            m = score.worst(batch.column(1).to_pylist())
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array(m[:, 0]), pa.array(m[:, 1])], ["y", "first", "second"])

        return each

    return [(r.y, r.first, r.second) for r in map_arrow(sample.select("y", "text"), make, "y int, first double, second double", "text").collect()]


def fit_svm(x: np.ndarray, y: np.ndarray, ridge: float) -> np.ndarray:
    """Squared-hinge support vector machine with equal weight for both classes, by Newton steps on the support vectors."""
    z = np.column_stack([x, np.ones(len(x))])
    share = np.where(y > 0, 0.5 / (y > 0).sum(), 0.5 / (y < 0).sum())
    w = np.zeros(z.shape[1])
    penalty = np.full(len(w), ridge)
    penalty[-1] = 1e-9
    for _ in range(50):
        on = y * (z @ w) < 1
        zs, ss = z[on], share[on]
        new = np.linalg.solve((zs * ss[:, None]).T @ zs + np.diag(penalty), zs.T @ (ss * y[on]))
        if np.abs(new - w).max() < 1e-9:
            break
        w = w + (new - w) * (1.0 if _ < 30 else 0.5)
    return w


def score_toxicity(docs: DataFrame, model: ToxicityModel, threshold: float = 0.5) -> DataFrame:
    """``docs`` with ``toxicity_score`` and ``toxicity_pred`` (columns of those names are replaced)."""
    spark = docs.sparkSession
    docs = docs.drop("toxicity_score", "toxicity_pred")
    shared = checked_broadcast(spark, model, model.nbytes, "the toxicity model")
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema] + ["toxicity_score double", "toxicity_pred int"])

    def make():
        score = Scorer(shared.value)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            s = score(batch.column(batch.schema.names.index("text")).to_pylist())
            return pa.RecordBatch.from_arrays([*batch.columns, pa.array(s), pa.array((s >= threshold).astype(np.int32))], [*batch.schema.names, "toxicity_score", "toxicity_pred"])

        return each

    return map_arrow(docs, make, schema, "text")
