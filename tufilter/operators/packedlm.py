"""Trigram models as packed arrays: interpolated Kneser-Ney without n-grams as strings or as rows.

Gives the probabilities of ``lm.train_kn`` at order 3. Words are 64-bit hashes (two words are equal if their hashes are) and
then places in the vocabulary, by falling counts; an n-gram is one whole number. The texts are read once and kept as coded
sentences. N-grams are counted in the task that reads them and dealt by their middle word, so a part has all that a trigram
needs: its context, its shorter n-gram and that one's context. What is shuffled are rows of many compressed n-grams.

A vocabulary of more than ``MOST_WORDS`` words, or a word that occurs more than ``MOST_MIDDLE`` times (all its n-grams are in
one part), is left to ``lm.train_kn`` and the joins of ``lm.perplexity``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast, TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tufilter.functions.text import ratio, tokens
from tufilter.operators import lm
from tufilter.sources.tables import give_back, materialize

BITS = 21  #: of a word's place
LOW = (1 << BITS) - 1
START, END, FIRST = 0, 1, 2  #: places of the marks, and of the most frequent word
MOST_WORDS = LOW - FIRST  #: the last place stands for unknown words
MOST_MIDDLE = 16_000_000
CHUNK = 1_000_000  #: tokens that a task codes at once
PART = 1_500_000  #: tokens of a part, about
RANGES = 16  #: groups in which counts of words are added up


def _squeeze(values: np.ndarray, rising: bool = False) -> bytes:
    """Numbers of 8 bytes, compressed byte by byte of equal place; differences where ``rising``."""
    v = np.ascontiguousarray(np.diff(values, prepend=values.dtype.type(0)) if rising else values)
    planes = np.ascontiguousarray(v.view(np.uint8).reshape(-1, 8).T).tobytes()
    return len(v).to_bytes(8, "little") + (pa.compress(planes, codec="zstd", asbytes=True) if len(v) else b"")


def _expand(raw: bytes, rising: bool = False, kind: type = np.int64) -> np.ndarray:
    n = int.from_bytes(raw[:8], "little")
    if not n:
        return np.zeros(0, dtype=kind)
    planes = np.frombuffer(pa.decompress(raw[8:], decompressed_size=8 * n, codec="zstd", asbytes=True), dtype=np.uint8)
    v = np.ascontiguousarray(planes.reshape(8, n).T).view(kind).ravel()
    return np.cumsum(v) if rising else v


def _chunks(batches: Iterator[pa.RecordBatch], lists: list[int]) -> Iterator[pa.Table]:
    """Rows of about ``CHUNK`` tokens in the columns ``lists``."""
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += sum(len(batch.column(i).flatten()) for i in lists)
        if n >= CHUNK:
            yield pa.Table.from_batches(held)
            held, n = [], 0
    if held:
        yield pa.Table.from_batches(held)


def _list(table: pa.Table, name: str) -> tuple[np.ndarray, np.ndarray]:
    """All numbers of a list column, and how many each row has."""
    column = table[name].combine_chunks()
    return np.asarray(column.flatten()), np.asarray(column.value_lengths().fill_null(0)).astype(np.int64)


def _summed(codes: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct codes in order, and the sums of their counts."""
    code, n = np.concatenate(codes), np.concatenate(counts)
    order = np.argsort(code, kind="stable")
    code, n = code[order], n[order]
    first = np.flatnonzero(np.concatenate([np.ones(min(1, len(code)), dtype=bool), code[1:] != code[:-1]]))
    return code[first], np.add.reduceat(n, first) if len(first) else n


def _dealt(part: np.ndarray, *columns: np.ndarray) -> Iterator[tuple]:
    """(part, its share of the columns); rows keep their order."""
    order = np.argsort(part, kind="stable")
    for own in np.split(order, np.flatnonzero(np.diff(part[order])) + 1) if len(order) else []:
        yield int(part[own[0]]), *[c[own] for c in columns]


def _windows(ids: np.ndarray, sizes: np.ndarray, end: bool) -> tuple[np.ndarray, np.ndarray]:
    """Trigrams of sentences (middle word, first word, predicted word), and the sentence of each."""
    wide = sizes + 2 + int(end)
    start = np.cumsum(wide) - wide
    stream = np.full(int(wide.sum()), START, dtype=np.int64)
    stream[np.repeat(start + 2 - (np.cumsum(sizes) - sizes), sizes) + np.arange(len(ids))] = ids
    if end:
        stream[start + 2 + sizes] = END
    predicted = np.ones(len(stream), dtype=bool)
    predicted[start] = predicted[start + 1] = False
    at = np.flatnonzero(predicted)
    return (stream[at - 1] << 2 * BITS) | (stream[at - 2] << BITS) | stream[at], np.repeat(np.arange(len(sizes)), sizes + int(end))


@dataclass
class Vocabulary:
    """Hashes of all words, sorted, and the place of each by falling counts."""

    hashes: np.ndarray
    places: np.ndarray

    def ids(self, hashes: np.ndarray) -> np.ndarray:
        if not len(self.hashes):
            return np.full(len(hashes), LOW, dtype=np.int64)
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, self.places[at].astype(np.int64), LOW)


@dataclass
class PackedModel:
    """``parts``: (part, codes, n), the counted trigrams of middle words whose place is ``part`` modulo ``n_parts``."""

    parts: DataFrame
    n_parts: int
    words: Broadcast  #: Vocabulary
    first: Broadcast  #: probability of each place as a word without context
    mass: float  #: backoff mass of the empty context
    cuts: tuple[list[float], list[float]]  #: discounts of two and of three words
    floor: float


def _table(rows: list[dict], schema: T.StructType) -> pa.Table:
    from pyspark.sql.pandas.types import to_arrow_schema

    return pa.Table.from_pylist(rows, schema=to_arrow_schema(schema))


def _to_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    for batch in batches:
        for i in range(len(batch)):
            yield batch.slice(i, 1).to_pylist()[0]


COUNTED = T.StructType().add("part", "long").add("codes", "binary").add("n", "binary")
MERGED = T.StructType([*COUNTED.fields]).add("kinds", T.ArrayType(T.LongType())).add("words", "binary").add("words_n", "binary")


def _added(pieces: DataFrame) -> DataFrame:
    """One row for each part, with the sums of its counts."""

    def add(t: pa.Table) -> pa.Table:
        code, n = _summed([_expand(r, True) for r in t["codes"].to_pylist()], [_expand(r) for r in t["n"].to_pylist()])
        return _table([{"part": t["part"][0].as_py(), "codes": _squeeze(code, True), "n": _squeeze(n)}], COUNTED)

    return pieces.groupBy("part").applyInArrow(add, COUNTED)


def _totals(rows: DataFrame, codes: str, n: str) -> tuple[np.ndarray, np.ndarray]:
    """Codes and their summed counts over all rows, on the driver: a number of 16 bytes for each word of the vocabulary."""

    def deal(batches):
        held = []
        for row in _to_rows(batches):
            held.append((_expand(row[codes], True), _expand(row[n])))
            if sum(len(c) for c, _ in held) > 4 * CHUNK:
                held = [_summed(*zip(*held))]
        if held:
            code, count = _summed(*zip(*held))
            made = [{"part": p, "codes": _squeeze(c, True), "n": _squeeze(k)} for p, c, k in _dealt(code % RANGES, code, count)]
            yield from _table(made, COUNTED).to_batches()

    found = _added(rows.select(codes, n).mapInArrow(deal, COUNTED)).select("codes", "n").toArrow().to_pylist()
    return _summed([np.zeros(0, dtype=np.int64)] + [_expand(r["codes"], True) for r in found], [np.zeros(0, dtype=np.int64)] + [_expand(r["n"]) for r in found])


def _kinds(n: np.ndarray) -> list[int]:
    """How many counts are one, two, three and four."""
    return [int((n == k).sum()) for k in (1, 2, 3, 4)]


def _cut(n: np.ndarray, cuts: list[float]) -> np.ndarray:
    return np.minimum(np.array(cuts)[np.minimum(n, 3) - 1], n)


def train(sentences: DataFrame, modified: bool = False, discount: float = 0.75, c: str = "text", tag: str = "lm") -> PackedModel | lm.NgramModel:
    """The model of ``lm.train_kn`` on the trigrams of ``sentences``; that one itself where this one cannot hold it."""
    spark = sentences.sparkSession

    def code(batches):
        for t in _chunks(batches, [0]):
            flat, sizes = _list(t, "h")
            words, ids, n = np.unique(flat, return_inverse=True, return_counts=True)
            row = {"words": _squeeze(words, True), "n": _squeeze(n.astype(np.int64)), "ids": _squeeze(ids.astype(np.int64)), "sizes": _squeeze(sizes)}
            yield from _table([row], CODED).to_batches()

    CODED = T.StructType().add("words", "binary").add("n", "binary").add("ids", "binary").add("sizes", "binary")
    coded = materialize(sentences.select(_hashes(c).alias("h")).mapInArrow(code, CODED), f"{tag}-coded")
    hashes, n = _totals(coded, "words", "n")
    if len(hashes) > MOST_WORDS or n.max(initial=0) > MOST_MIDDLE:
        return lm.train_kn(lm.ngram_counts(sentences, 3, c), 3, discount, modified, tag)
    n_parts = max(1, -(-int(n.sum()) // PART))
    places = np.empty(len(n), dtype=np.int32)
    places[np.argsort(-n, kind="stable")] = np.arange(FIRST, FIRST + len(n), dtype=np.int32)
    words = spark.sparkContext.broadcast(Vocabulary(hashes, places))
    size = FIRST + len(n)
    del hashes, n, places
    give_back()

    def count(batches):
        vocabulary = words.value
        for row in _to_rows(batches):
            ids = vocabulary.ids(_expand(row["words"], True))[_expand(row["ids"])]
            code, n = np.unique(_windows(ids, _expand(row["sizes"]), True)[0], return_counts=True)
            made = [{"part": p, "codes": _squeeze(own, True), "n": _squeeze(k)} for p, own, k in _dealt((code >> 2 * BITS) % n_parts, code, n.astype(np.int64))]
            yield from _table(made, COUNTED).to_batches()

    def merge(t: pa.Table) -> pa.Table:
        code, n = _summed([_expand(r, True) for r in t["codes"].to_pylist()], [_expand(r) for r in t["n"].to_pylist()])
        pairs, before = np.unique(_pair(code), return_counts=True)  # how many tokens precede each
        ends, pairs_n = np.unique(pairs & LOW, return_counts=True)  # all pairs of a middle word are here
        row = {"part": t["part"][0].as_py(), "codes": _squeeze(code, True), "n": _squeeze(n), "kinds": _kinds(n) + _kinds(before)}
        return _table([row | {"words": _squeeze(ends, True), "words_n": _squeeze(pairs_n.astype(np.int64))}], MERGED)

    parts = materialize(coded.mapInArrow(count, COUNTED).groupBy("part").applyInArrow(merge, MERGED), f"{tag}-parts")
    at, before = _totals(parts, "words", "words_n")
    kinds = parts.agg(*[F.coalesce(F.sum(F.col("kinds")[i]), F.lit(0)) for i in range(8)]).first()
    cuts = [lm.discounts_of(*k) if modified else [discount] * 3 for k in (_kinds(before), kinds[4:], kinds[:4])]
    floor = 1.0 / (len(at) + 1)
    d, total = _cut(before, cuts[0]), int(before.sum())
    mass = float(d.sum() / total) if total else 1.0
    first = np.full(size, mass * floor)
    first[at] = (before - d) / max(total, 1) + mass * floor
    shared = spark.sparkContext.broadcast(first)
    del at, before, d, first
    give_back()
    return PackedModel(parts.select("part", "codes", "n"), n_parts, words, shared, mass, (cuts[1], cuts[2]), floor)


def _hashes(c: str):
    return F.transform(tokens(c), lambda w: F.xxhash64(w))


def _pair(code: np.ndarray) -> np.ndarray:
    """The last two words of trigrams."""
    return ((code >> 2 * BITS) << BITS) | (code & LOW)


def _find(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of ``keys`` in a sorted table, and whether they are there."""
    if not len(table):
        return np.zeros(len(keys), dtype=np.int64), np.zeros(len(keys), dtype=bool)
    at = np.minimum(np.searchsorted(table, keys), len(table) - 1)
    return at, table[at] == keys


class _Order:
    """N-grams of one order in a part, sorted: their counts, and the total and backoff mass of each context."""

    def __init__(self, code: np.ndarray, n: np.ndarray, cuts: list[float]):
        self.code, self.n, self.d = code, n, _cut(n, cuts)
        context = code >> BITS
        start = np.flatnonzero(np.concatenate([np.ones(min(1, len(code)), dtype=bool), context[1:] != context[:-1]]))
        self.context = context[start]
        self.total = np.add.reduceat(n, start) if len(start) else n
        self.mass = np.add.reduceat(self.d, start) / self.total if len(start) else self.d

    def over(self, code: np.ndarray, below: np.ndarray) -> np.ndarray:
        """Probabilities of n-grams, given those of their shorter ones."""
        c, seen = _find(self.context, code >> BITS)
        at, there = _find(self.code, code)
        if not len(self.code):
            return below
        p = np.where(seen, self.mass[c], 1.0) * below
        return np.where(there, (self.n[at] - self.d[at]) / self.total[c] + p, p)


ASKED = T.StructType().add("side", "integer").add("part", "long").add("chunk", "long").add("rows", "binary").add("codes", "binary").add("keys", "binary")
ANSWERED = T.StructType().add("chunk", "long").add("side", "integer").add("rows", "binary").add("sums", "binary").add("keys", "binary")


def perplexities(sentences: DataFrame, keys: list[str], models: dict[str, PackedModel | lm.NgramModel], end: bool = True, unknown: str = "include") -> DataFrame:
    """(keys, ppl_<c> of each text column c of ``models``), as ``lm.perplexity`` gives them (null without a token).

    The texts are read once for all models. A task sends its trigrams to the parts of the models, in rows of many, and gets
    sums of logarithms back, so no token is a row.
    """
    if not all(isinstance(m, PackedModel) for m in models.values()):
        out = None
        for c, m in models.items():
            one = {c: m}
            own = perplexities(sentences, keys, one, end, unknown) if isinstance(m, PackedModel) else lm.perplexity(sentences.select(*keys, c), keys, m, c, end, unknown).select(*keys, F.col("ppl").alias(f"ppl_{c}"))
            out = own if out is None else out.join(own, keys, "full")
        return out
    names, packed = list(models), [models[c] for c in models]
    held = [(m.n_parts, m.words, m.first, m.mass, m.cuts, m.floor) for m in packed]

    def ask(batches):
        task = TaskContext.get().partitionId() << 32
        for k, t in enumerate(_chunks(batches, list(range(len(keys), len(keys) + len(names))))):
            made, kept = [], t.select(keys)
            for side, (c, (n_parts, words, *_)) in enumerate(zip(names, held)):
                flat, sizes = _list(t, f"_h{side}")
                distinct, back = np.unique(flat, return_inverse=True)
                code, row = _windows(words.value.ids(distinct)[back], sizes, end)
                if unknown == "exclude":
                    code, row = code[code & LOW != LOW], row[code & LOW != LOW]
                kept = kept.append_column(f"_n{side}", pa.array(np.bincount(row, minlength=len(t)).astype(np.int64)))
                for p, own, r in _dealt((code >> 2 * BITS) % n_parts, code, row):
                    made.append({"side": side, "part": p, "chunk": task + k, "rows": _squeeze(r, True), "codes": _squeeze(own), "keys": None})
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, kept.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as writer:
                writer.write_table(kept)
            made.append({"side": 0, "part": k % held[0][0], "chunk": task + k, "rows": None, "codes": None, "keys": sink.getvalue().to_pybytes()})
            yield from _table(made, ASKED).to_batches()

    def answer(asked: pa.Table, part: pa.Table) -> pa.Table:
        made = []
        if len(asked):
            side = asked["side"][0].as_py()
            _, _, first, mass, cuts, floor = held[side]
            code, n = (_expand(part["codes"][0].as_py(), True), _expand(part["n"][0].as_py())) if len(part) else [np.zeros(0, dtype=np.int64)] * 2
            three, two = _Order(code, n, cuts[1]), _Order(*np.unique(_pair(code), return_counts=True), cuts[0])
        for i in range(len(asked)):
            row = {c: asked[c][i].as_py() for c in ("chunk", "side", "rows", "codes", "keys")}
            if row["keys"] is not None:
                made.append({"chunk": row["chunk"], "side": -1, "rows": None, "sums": None, "keys": row["keys"]})
                continue
            wanted, back = np.unique(_expand(row["codes"]), return_inverse=True)
            last = wanted & LOW
            p = np.where(last < len(first.value), first.value[np.minimum(last, len(first.value) - 1)], mass * floor)
            p = np.log10(three.over(wanted, two.over(_pair(wanted), p)))[back]
            units, at = np.unique(_expand(row["rows"], True), return_index=True)
            made.append({"chunk": row["chunk"], "side": side, "rows": _squeeze(units, True), "sums": _squeeze(np.add.reduceat(p, at)), "keys": None})
        return _table(made, ANSWERED)

    def gather(t: pa.Table) -> pa.Table:
        kept = next(pa.ipc.open_stream(r).read_all() for r in t["keys"].to_pylist() if r is not None)
        sums = np.zeros((len(names), len(kept)))
        for side, rows, own in zip(t["side"].to_pylist(), t["rows"].to_pylist(), t["sums"].to_pylist()):
            if rows is not None:
                sums[side][_expand(rows, True)] += _expand(own, kind=np.float64)
        for side in range(len(names)):
            kept = kept.append_column(f"_l{side}", pa.array(sums[side]))
        return kept.select([f.name for f in GATHERED.fields])

    key_fields = [f for k in keys for f in sentences.select(k).schema.fields]
    GATHERED = T.StructType([*key_fields, *[f for i in range(len(names)) for f in (T.StructField(f"_n{i}", T.LongType()), T.StructField(f"_l{i}", T.DoubleType()))]])
    asked = sentences.select(*keys, *[_hashes(c).alias(f"_h{i}") for i, c in enumerate(names)]).mapInArrow(ask, ASKED)
    parts = None
    for i, m in enumerate(packed):
        own = m.parts.select(F.lit(i).alias("side"), "part", "codes", "n")
        parts = own if parts is None else parts.unionByName(own)
    answered = asked.groupBy("side", "part").cogroup(parts.groupBy("side", "part")).applyInArrow(answer, ANSWERED)
    found = answered.groupBy("chunk").applyInArrow(gather, GATHERED)
    each = found.groupBy(*keys).agg(*[F.sum(f"_{x}{i}").alias(f"_{x}{i}") for i in range(len(names)) for x in "nl"])
    return each.select(*keys, *[F.when(F.col(f"_n{i}") > 0, F.pow(F.lit(10.0), -ratio(F.col(f"_l{i}"), F.col(f"_n{i}")))).alias(f"ppl_{c}") for i, c in enumerate(names)])
