"""Compression classifier of text quality.

Two zstandard dictionaries are trained, one on text labelled good and one on text labelled bad. A text is cut into
blocks, each block is compressed with either dictionary, and the compressed sizes, divided by the raw size, say which
dictionary fits better. A logistic calibration on training labels turns the normalised sizes and their difference into
a probability of the good class.

Fitting uses a bounded, documented sample of rows (``per_class`` labelled documents): the dictionaries are built from at
most ``blocks_per_text`` blocks all over each text, the calibration compresses whole texts. Scoring reads every whole
text. The score of a text never depends on its id, language, source or label.

Nulls and edge cases: a null or empty text has raw size 0 and gets the calibrated score of zero evidence (the share of
good labels among training texts); a null id is scored like any other; repeated rows give repeated results; an empty
table gives an empty result. With labels of one class only, or none, every score is the training share (0.5 if there
are no labels).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tufilter.llm.common import bounded_sample, checked_broadcast, fit_logistic, held_out, map_arrow, materialize, sigmoid

HOLD_MODULUS, HOLD_REMAINDER = 5, 0


@dataclass(frozen=True)
class CompressionConfig:
    per_class: int = 2000  #: labelled documents drawn for each class
    blocks_per_text: int = 8  #: blocks of a drawn text that dictionaries are built from, spread over the whole text
    dictionary_bytes: int = 65_536
    block_bytes: int = 2048
    level: int = 3


@dataclass
class CompressionModel:
    config: CompressionConfig
    good: bytes
    bad: bytes
    weights: np.ndarray
    prior: float

    def compressors(self):
        make = lambda d: zstandard.ZstdCompressor(
            level=self.config.level, dict_data=zstandard.ZstdCompressionDict(d), write_content_size=False, write_dict_id=False
        )
        return make(self.good), make(self.bad)

    def scorer(self):
        """A function from a list of texts to an array of probabilities."""
        if not self.good:
            return lambda texts: np.full(len(texts), self.prior)
        pair, block = self.compressors(), self.config.block_bytes

        def score(texts: list[str | None]) -> np.ndarray:
            x = np.array([_sizes(t, *pair, block) for t in texts], dtype=np.float64).reshape(len(texts), 4)
            p = sigmoid(_features(x) @ self.weights[:-1] + self.weights[-1])
            return np.where(x[:, 2] == 0, self.prior, p)

        return score


def _blocks(text: str | None, block: int) -> list[bytes]:
    raw = (text or "").encode("utf-8", "replace")
    return [raw[i : i + block] for i in range(0, len(raw), block)]


def _sizes(text, good, bad, block: int) -> tuple[float, float, float, float]:
    parts = _blocks(text, block)
    g = sum(len(good.compress(p)) for p in parts)
    b = sum(len(bad.compress(p)) for p in parts)
    return g, b, sum(map(len, parts)), len(parts)


def _features(x: np.ndarray) -> np.ndarray:
    """Normalised difference, its sign-preserving relative form, both normalised sizes, and block shortness."""
    g, b, raw, n = x.T
    raw = np.maximum(raw, 1.0)
    frame = 12.0 * n  # bytes of a frame that any block costs
    g, b = np.maximum(g - frame, 1.0), np.maximum(b - frame, 1.0)
    return np.column_stack([(b - g) / raw, (b - g) / (b + g), g / raw, b / raw, 1.0 / np.log2(raw + 2.0)])


def drawn_labels(labels: DataFrame, label: str, per_class: int) -> DataFrame:
    """(doc_id, y) of a bounded hash sample of the labelled documents outside the held-out fold."""
    clean = (
        labels.filter(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"), HOLD_MODULUS, HOLD_REMAINDER))
        .select("doc_id", F.col(label).cast("int").alias("y"))
        .groupBy("doc_id")
        .agg(F.max("y").alias("y"))
    )
    return bounded_sample(clean, "doc_id", "y", per_class)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, per_class: int) -> DataFrame:
    """(y, h, text): whole texts of a bounded sample of labelled training documents, equal texts of a class once.

    The label table is sampled first, so only ids drawn (a bounded number) are broadcast to the documents. The sample
    is written to the shared scratch folder: its texts stay on the executors.
    """
    drawn = F.broadcast(drawn_labels(labels, label, per_class))
    rows = docs.select("doc_id", "text").join(drawn, "doc_id").filter(F.length("text") > 0)
    return materialize(rows.select("y", F.xxhash64("text").alias("h"), "text").dropDuplicates(["y", "h"]), f"sample-{label}")


def train_share(labels: DataFrame, label: str) -> float | None:
    """Share of label 1 among labelled training documents; None without any."""
    kept = labels.filter(~held_out(F.col("doc_id"), HOLD_MODULUS, HOLD_REMAINDER))
    ones, all_ = kept.agg(F.count_if(F.col(label) == 1), F.count_if(F.col(label).isin(0, 1))).first()
    return ones / all_ if all_ else None


def excerpts(text: Column, size: int, count: int) -> Column:
    """At most ``count`` stretches of ``size`` characters, spread evenly over the whole text (a shorter text is one)."""
    steps = F.least(F.ceil(F.length(text) / size).cast("int"), F.lit(count))
    place = lambda i: F.floor(i * F.greatest(F.length(text) - size, F.lit(0)) / F.greatest(steps - 1, F.lit(1))).cast("int")
    return F.transform(F.sequence(F.lit(0), F.greatest(steps, F.lit(1)) - 1), lambda i: F.substring(text, place(i) + 1, F.lit(size)))


def fit_quality(docs: DataFrame, labels: DataFrame, config: CompressionConfig = CompressionConfig()) -> CompressionModel:
    """Dictionaries from stretches all over the texts of two thirds of the sample; the other third calibrates, by the
    sizes of its whole texts, which are compressed on the executors."""
    sample = labelled_sample(docs, labels, "quality", config.per_class)
    share = train_share(labels, "quality")
    prior = 0.5 if share is None else share
    third = F.pmod(F.xxhash64("h", F.lit(5)), F.lit(3))
    parts = sample.filter(third != 0).select("y", "h", F.posexplode(excerpts(F.col("text"), config.block_bytes, config.blocks_per_text)).alias("at", "part"))
    blocks: dict[int, list[bytes]] = {0: [], 1: []}
    for r in sorted(parts.collect(), key=lambda r: (r.h, r.y, r.at)):
        blocks[r.y] += _blocks(r.part, config.block_bytes)
    dictionaries = {}
    for y, own in blocks.items():
        try:
            dictionaries[y] = zstandard.train_dictionary(config.dictionary_bytes, own).as_bytes() if len(own) >= 8 else b""
        except zstandard.ZstdError:  # too little text for a trained dictionary: raw content serves
            dictionaries[y] = b""
        if not dictionaries[y]:
            dictionaries[y] = b"".join(own)[-config.dictionary_bytes :]
    model = CompressionModel(config, dictionaries[1], dictionaries[0], np.zeros(6), prior)
    flat = CompressionModel(config, b"", b"", np.zeros(6), prior)
    if not (model.good and model.bad):
        return flat
    shared = checked_broadcast(docs.sparkSession, model, len(model.good) + len(model.bad), "the dictionaries")

    def make():
        pair = shared.value.compressors()

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            sizes = [_sizes(t, *pair, config.block_bytes) for t in batch.column(2).to_pylist()]
            return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(sizes, pa.list_(pa.float64()))], ["y", "h", "sizes"])

        return each

    check = sorted((r.h, r.y, r.sizes) for r in map_arrow(sample.filter(third == 0).select("y", "h", "text"), make, "y int, h bigint, sizes array<double>", "text").collect())
    y = np.array([r[1] for r in check], dtype=np.float64)
    if not 0 < y.sum() < len(y):
        return flat
    model.weights = fit_logistic(_features(np.array([r[2] for r in check])), y, ridge=1e-5)
    # the sample is balanced, the corpus is not: move the intercept from the sample's odds to the corpus's
    if 0 < prior < 1:
        model.weights[-1] += np.log(prior / (1 - prior)) - np.log(y.mean() / (1 - y.mean()))
    return model


def score_quality(docs: DataFrame, model: CompressionModel, threshold: float = 0.3) -> DataFrame:
    """All columns of ``docs`` plus ``quality_score`` and ``quality_pred``; narrow, one pass over the texts."""
    shared = checked_broadcast(docs.sparkSession, model, len(model.good) + len(model.bad), "the quality model")
    names = [c for c in docs.columns if c not in ("quality_score", "quality_pred")]
    docs = docs.select(*names)
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema] + ["quality_score double", "quality_pred int"])

    def make():
        score = shared.value.scorer()

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            s = score(batch.column(batch.schema.get_field_index("text")).to_pylist())
            return pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(s), pa.array((s >= threshold).astype(np.int32))], [*batch.schema.names, "quality_score", "quality_pred"]
            )

        return each

    return map_arrow(docs, make, schema, "text")
