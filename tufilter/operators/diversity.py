"""Diversity of a selection by cosine similarity (the vectors and thresholds are ours; the reference gives none).

``exact``: all pairs above the threshold, compared in blocks of bounded size, for small tables.
``lsh``: pairs that share a bucket of random-hyperplane bits in some band. Packed vectors go to their buckets, where all pairs
are compared; large buckets are cut into blocks and all pairs of blocks meet, so the number of bands alone decides the recall.
Bands are taken a few at a time, so the disk holds a few copies of the vectors and not one for each band; the cosine is exact.
``window``: compares a unit with the units ranked just before it.
Greedy keeping (best first, drop what is too close to something kept) is reached by rounds in which every unit that is
better than all its undecided neighbours stays and its neighbours go; the result equals the sequential walk.

Vectors that are null, of another length than most, or hold null or non-finite numbers take no part in pairs; a vector of
zeros has cosine 0 to all.
"""

from __future__ import annotations

import ctypes
import functools
import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tufilter.functions.text import hash_number, text
from tufilter.sources.tables import materialize

EXACT_BYTES = 256 << 20  #: the exact way is refused above this size of all vectors
PART_BYTES = 8 << 20  #: vectors that a task of the exact way holds
BLOCK = 512
BUCKET = 16384  #: vectors of a bucket that one task compares
BLOCK_BYTES = 64 << 20  #: numbers of a block, at most
TILE = 1024
BESIDE_BYTES = 192 << 20  #: packed vectors that one pass deals to buckets, unless ``PASS`` bands have more
PASS = 8  #: bands of a pass, at least
PAIR_S, ROW_S = 7e-9, 8e-6  #: seconds for a pair that is compared and for a vector that is dealt, to weigh bits against bands


def segment_vector(df: DataFrame, key: str, c: str, kind: str = "words", size: int = 256, n: int = 3) -> DataFrame:
    """(key, vec): hashed counts of words or of character n-grams. Narrow; slots are hashed by expressions."""
    if kind == "words":
        parts = F.regexp_extract_all(F.lower(text(c)), F.lit(r"\p{L}+"), F.lit(0))
    elif kind == "chars":
        low = F.lower(text(c))
        parts = F.transform(F.sequence(F.lit(1), F.greatest(F.length(low) - n + 1, F.lit(1))), lambda i: F.substring(low, i, F.lit(n)))
    else:
        raise ValueError(f"unknown kind {kind}")
    slots = F.transform(parts, lambda w: (hash_number("", w) % size).cast("int"))
    kind_of = df.schema[key].dataType.simpleString()

    def count(batches):
        for batch in batches:
            slots = batch.column(1)
            row = np.repeat(np.arange(len(batch)), np.diff(np.asarray(slots.offsets)))
            counts = np.bincount(row * size + np.asarray(slots.flatten(), dtype=np.int64), minlength=len(batch) * size).astype(np.float64)
            vec = pa.ListArray.from_arrays(pa.array(np.arange(len(batch) + 1, dtype=np.int32) * size), pa.array(counts))
            yield pa.RecordBatch.from_arrays([batch.column(0), vec], [key, "vec"])

    return df.select(key, slots.alias("s")).mapInArrow(count, f"`{key}` {kind_of}, vec array<double>")


def usable(vectors: DataFrame, key: str, vec: str) -> DataFrame:
    """(id, v): the vectors that take part, as doubles."""
    x = F.col(vec)
    fine = F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < float("inf")))
    clean = vectors.filter(F.col(key).isNotNull() & x.isNotNull() & fine & (F.size(x) > 0)).select(F.col(key).cast("long").alias("id"), x.cast("array<double>").alias("v"))
    sizes = clean.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").limit(1).collect()
    return clean.filter(F.size("v") == sizes[0]["n"]) if sizes else clean


def _unit_matrix(column: pa.Array) -> np.ndarray:
    m = np.asarray(column.flatten(), dtype=np.float64).reshape(len(column), -1)
    norm = np.sqrt((m * m).sum(axis=1))
    return m / np.where(norm > 0, norm, 1.0)[:, None]


def close_pairs_exact(vectors: DataFrame, tau: float, key: str = "vec_id", vec: str = "embedding") -> DataFrame:
    """(a, b, cosine) with a < b and cosine above tau, by all pairs; for tables up to ``EXACT_BYTES``."""

    def close(ids, m, other_ids, other):
        del m, other

        def rows(x, y, cos):
            return [np.minimum(ids[x], other_ids[y]), np.maximum(ids[x], other_ids[y]), cos]

        return rows

    return _all_pairs(vectors, tau, key, vec, close, ["a", "b", "cosine"], "a bigint, b bigint, cosine double")


def _all_pairs(vectors: DataFrame, tau: float, key: str, vec: str, use, names: list[str], schema: str) -> DataFrame:
    """What ``use(ids, m, other ids, other m)`` makes of the places and cosines of all pairs above tau, each pair once.

    Vectors are cut by a hash of their id into parts of about ``PART_BYTES``. One part at a time is broadcast, and those of
    its own and of later parts pass by it: no vector is copied for the pairs that it is in, and a task holds one part.
    """
    clean = usable(vectors, key, vec)
    first = clean.agg(F.count("*"), F.max(F.size("v"))).first()
    if first[0] * 8 * (first[1] or 0) > EXACT_BYTES:
        raise ValueError(f"{first[0]} vectors are too many for all pairs; use the method lsh")
    parts = max(1, -(-first[0] * 8 * (first[1] or 0) // PART_BYTES))
    clean = clean.repartition(max(1, min(256, -(-first[0] // BLOCK))), "id").withColumn("own", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int"))
    clean = materialize(clean, "vectors")
    out = None
    for part in range(parts):
        held = clean.filter(F.col("own") == part).select("id", "v").toArrow().combine_chunks()
        shared = clean.sparkSession.sparkContext.broadcast((np.asarray(held["id"].combine_chunks()), np.asarray(held["v"].combine_chunks().flatten()).reshape(len(held), -1) if len(held) else None))
        found = clean.filter(F.col("own") >= part).mapInArrow(_beside(part, shared, tau, use, names), schema)
        out = found if out is None else out.unionByName(found)
    return out


def _beside(part: int, shared, tau: float, use, names: list[str]):
    def run(batches):
        other_ids, other = shared.value
        if other is None:
            return
        norm = np.sqrt((other * other).sum(axis=1))
        other = other / np.where(norm > 0, norm, 1.0)[:, None]
        for batch in batches:
            for start in range(0, len(batch), BLOCK):
                rows = batch.slice(start, BLOCK)
                ids, m, own = np.asarray(rows.column(0)), _unit_matrix(rows.column(1)), np.asarray(rows.column(2))
                for at in range(0, len(other), 8 * BLOCK):
                    right = slice(at, at + 8 * BLOCK)
                    cos = m @ other[right].T
                    x, y = np.nonzero((cos > tau) & ((own[:, None] != part) | (ids[:, None] < other_ids[right][None, :])))
                    made = use(ids, m, other_ids[right], other[right])(x, y, cos[x, y])
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in made], names)

    return run


def bands_for(tau: float, bits: int, recall: float) -> int:
    """Bands of ``bits`` hyperplanes by which a pair at cosine ``tau`` shares a bucket with probability ``recall``."""
    same = (1.0 - math.acos(tau) / math.pi) ** bits
    return max(1, math.ceil(math.log(1.0 - recall) / math.log(1.0 - same)))


def bits_for(n: int, bits: int) -> int:
    """Hyperplanes of a band: more than ``bits`` where buckets would hold more than half of ``BUCKET`` of the ``n`` vectors."""
    return max(bits, min(20, math.ceil(math.log2(max(1, 2 * n / BUCKET)))))


def cheapest_bits(n: int, tau: float, recall: float, like: float) -> int:
    """Hyperplanes of a band for which ``n`` vectors of mean cosine ``like`` take least work: more leave fewer pairs to
    compare, but need more bands. The recall is the same."""
    same = 1.0 - math.acos(min(1.0, max(-1.0, like))) / math.pi
    work = lambda b: bands_for(tau, b, recall) * (ROW_S * n + PAIR_S * n * n / 2 * same**b)
    return min(range(1, 21), key=work)


class Buckets:
    """Random hyperplanes: the bucket of a unit vector in each band. ``close_pairs_lsh`` and ``lsh_recall`` share it."""

    def __init__(self, size: int, tau: float, bits: int, recall: float, seed: int):
        self.bits, self.bands = bits, bands_for(tau, bits, recall)
        self.planes = np.random.default_rng(seed).standard_normal((size, self.bands * bits))

    def __call__(self, m: np.ndarray, first: int = 0, end: int | None = None) -> np.ndarray:
        """Codes of the bands from ``first`` to before ``end``."""
        end = self.bands if end is None else end
        signs = m @ self.planes[:, first * self.bits : end * self.bits] > 0
        return (signs.reshape(len(m), end - first, self.bits) * (1 << np.arange(self.bits))).sum(axis=2).astype(np.int32)


def lsh_recall(vectors: DataFrame, taus: list[float], key: str = "vec_id", vec: str = "embedding", bits: int = 6, recall: float = 0.97, seed: int = 3) -> DataFrame:
    """(tau, pairs, found, recall): pairs above each threshold, and those that ``close_pairs_lsh`` at the lowest one gives.

    That search compares all pairs of a bucket, so it gives a pair exactly if some bucket has both. This is decided here
    where the exact way meets the pair; no pair is written.
    """
    low = min(taus)

    def hits(ids, m, other_ids, other):
        buckets = Buckets(m.shape[1], low, bits, recall, seed)
        left, right = buckets(m), np.concatenate([buckets(other[i : i + BLOCK]) for i in range(0, len(other), BLOCK)])

        def rows(x, y, cos):
            hit = np.zeros(len(x), dtype=bool)
            for i in range(0, len(x), 16 * BLOCK):
                hit[i : i + 16 * BLOCK] = (left[x[i : i + 16 * BLOCK]] == right[y[i : i + 16 * BLOCK]]).any(axis=1)
            above = [cos > t for t in taus]
            return [np.array(taus, dtype=np.float64), np.array([c.sum() for c in above], dtype=np.int64), np.array([(c & hit).sum() for c in above], dtype=np.int64)]

        return rows

    counted = _all_pairs(vectors, low, key, vec, hits, ["tau", "pairs", "found"], "tau double, pairs bigint, found bigint")
    summed = counted.groupBy("tau").agg(F.sum("pairs").alias("pairs"), F.sum("found").alias("found")).filter("pairs > 0")
    return summed.select("tau", "pairs", "found", (F.col("found") / F.col("pairs")).alias("recall"))


def close_pairs_lsh(vectors: DataFrame, tau: float, key: str = "vec_id", vec: str = "embedding", bits: int = 6, recall: float = 0.97, seed: int = 3, block: int = BUCKET) -> DataFrame:
    """(a, b, cosine): pairs with cosine above tau that agree in all bits of some band; at least ``recall`` of the pairs
    at ``tau`` in expectation, and more of closer ones.

    A pass deals the packed vectors to their buckets of some bands. A bucket of more than ``block`` vectors is cut into
    blocks, and every pair of blocks is compared: nothing in a bucket is left out. A pair is given by the first band of a
    pass that it shares, and written; the shuffle of a pass is gone before the next.
    """
    held = materialize(vectors.select(key, vec), "vectors")  # making them may be dear, and they are read twice
    packed = materialize(usable(held, key, vec).mapInArrow(_packed_batches, "id bigint, v binary, size int"), "packed")
    n, size, bytes_ = packed.agg(F.count("*"), F.max("size"), F.sum(F.length("v"))).first()
    if not n:
        return packed.select(F.col("id").alias("a"), F.col("id").alias("b"), F.lit(0.0).alias("cosine"))
    like = _mean_cosine(packed, size, n)
    bits = max(bits_for(n, bits), cheapest_bits(n, tau, recall, like))
    bands = bands_for(tau, bits, recall)
    step = max(PASS, BESIDE_BYTES // (bytes_ + 64 * n))
    block = min(block, max(TILE, BLOCK_BYTES // (8 * size)))
    out = None
    for first in range(0, bands, step):
        found = materialize(_pairs_of_bands(packed, Search(size, tau, bits, recall, seed, block, first, min(bands, first + step)), n), "pairs")
        out = found if out is None else out.unionByName(found)
    return out if bands <= step else materialize(out.groupBy("a", "b").agg(F.max("cosine").alias("cosine")), "close")


@dataclass(frozen=True)
class Search:
    """What a pass of ``close_pairs_lsh`` does: the bands from ``first`` to before ``end``."""

    size: int
    tau: float
    bits: int
    recall: float
    seed: int
    block: int
    first: int
    end: int

    def coded(self, batches):
        """(ids, packed vectors, place of the bucket in each band, codes) of a few vectors at a time."""
        _one_thread()
        buckets = Buckets(self.size, self.tau, self.bits, self.recall, self.seed)
        for batch in batches:
            for start in range(0, len(batch), 4 * BLOCK):
                rows = batch.slice(start, 4 * BLOCK)
                m = _dense(rows.column(1), self.size)
                norm = np.sqrt((m * m).sum(axis=1))
                code = buckets(m / np.where(norm > 0, norm, 1.0)[:, None], self.first, self.end)
                yield np.asarray(rows.column(0)), rows.column(1), (np.arange(code.shape[1], dtype=np.int64) << self.bits) + code, code


@functools.cache
def _one_thread() -> None:
    """A task has one core: the threads of the matrix library would only wait for each other beside it."""
    with open("/proc/self/maps") as maps:
        libraries = {line.split()[-1] for line in maps if "openblas" in line}
    for path in libraries:
        library = ctypes.CDLL(path)
        for name in ("scipy_openblas_set_num_threads64_", "scipy_openblas_set_num_threads", "openblas_set_num_threads64_", "openblas_set_num_threads"):
            if hasattr(library, name):
                getattr(library, name)(1)
                break


def _pairs_of_bands(packed: DataFrame, search: Search, n: int) -> DataFrame:
    """(a, b, cosine) of pairs that share a bucket of the bands of ``search``, each once."""
    shared = None
    if n > search.block:  # else no bucket is larger

        def count(batches):
            n = None
            for _, _, at, _ in search.coded(batches):
                n = np.bincount(at.ravel(), minlength=at.shape[1] << search.bits) + (0 if n is None else n)
            if n is not None:
                at = np.flatnonzero(n)
                yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(n[at])], ["bucket", "n"])

        sizes = packed.select("id", "v").mapInArrow(count, "bucket bigint, n bigint").groupBy("bucket").agg(F.sum("n").alias("n"))
        large = materialize(sizes.filter(F.col("n") > search.block), "large").sort("bucket").toArrow()  # a row for ``block`` vectors of a band, at most
        shared = packed.sparkSession.sparkContext.broadcast((np.asarray(large["bucket"]), -(-np.asarray(large["n"]) // search.block)))

    def deal(batches):
        names, blocks = shared.value if shared else (np.array([], dtype=np.int64),) * 2
        for ids, vectors, at, code in search.coded(batches):
            flat = at.ravel()
            row = np.repeat(np.arange(len(ids)), at.shape[1])
            k = np.ones(len(flat), dtype=np.int64)
            if len(names):
                place = np.minimum(np.searchsorted(names, flat), len(names) - 1)
                k = np.where(names[place] == flat, blocks[place], 1)
            # a vector goes once to each pair of blocks that its own is in; most buckets are one block
            copy = np.repeat(np.arange(len(flat)), k)
            other = np.arange(len(copy)) - np.repeat(np.cumsum(k) - k, k)
            own = (((ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)).astype(np.int64))[row[copy]] % k[copy]
            met = (flat[copy] << 32) | (np.minimum(own, other) << 16) | np.maximum(own, other)
            side = np.where(own == other, 3, np.where(own < other, 1, 2)).astype(np.int8)
            codes = pa.FixedSizeBinaryArray.from_buffers(pa.binary(4 * code.shape[1]), len(ids), [None, pa.py_buffer(np.ascontiguousarray(code))]).cast(pa.binary())
            back = pa.array(row[copy])
            for start in range(0, len(copy), 16 * BLOCK):
                some = slice(start, start + 16 * BLOCK)
                part = back.slice(start, 16 * BLOCK)
                yield pa.RecordBatch.from_arrays([pa.array(met[some]), pa.array(ids[row[copy[some]]]), pa.array(side[some]), codes.take(part), vectors.take(part)], ["met", "id", "side", "code", "v"])

    dealt = packed.select("id", "v").mapInArrow(deal, "met bigint, id bigint, side tinyint, code binary, v binary")

    def compare(batches):
        _one_thread()
        waiting: list[pa.RecordBatch] = []  # of a bucket that goes on
        for batch in batches:
            if not len(batch):
                continue
            met = np.asarray(batch.column(0))
            cuts = np.flatnonzero(met[1:] != met[:-1]) + 1
            if waiting and waiting[-1].column(0)[0].as_py() != met[0]:
                cuts = np.concatenate([[0], cuts])
            if len(cuts):
                yield _found(search, [*waiting, batch.slice(0, cuts[-1])])
                waiting = []
            waiting.append(batch.slice(cuts[-1] if len(cuts) else 0))
        if waiting:
            yield _found(search, waiting)

    return dealt.repartition("met").sortWithinPartitions("met").mapInArrow(compare, "a bigint, b bigint, cosine double")


def _found(search: Search, batches: list[pa.RecordBatch]) -> pa.RecordBatch:
    """The pairs above tau of whole buckets (or pairs of blocks), whose rows stand together."""
    t = pa.Table.from_batches(batches)
    met, ids, side = (np.asarray(t[c].combine_chunks()) for c in ("met", "id", "side"))
    v, code = t["v"].combine_chunks(), np.frombuffer(b"".join(t["code"].to_pylist()), dtype=np.int32).reshape(len(t), -1)
    starts = np.concatenate([[0], np.flatnonzero(met[1:] != met[:-1]) + 1, [len(met)]])
    slack = 1e-6 + 2e-7 * search.size  # more than sums of 32-bit products can be off
    found, begin, until = [], 0, 0
    for s, e in zip(starts[:-1].tolist(), starts[1:].tolist()):
        if e - s < 2:
            continue
        if e > until:  # small buckets are unpacked many at a time
            begin, until = s, int(starts[max(np.searchsorted(starts, e), np.searchsorted(starts, s + 2 * BLOCK, "right") - 1)])
            m = _dense(v.slice(begin, until - begin), search.size)
            norm = np.sqrt((m * m).sum(axis=1))
            low = (m / np.where(norm > 0, norm, 1.0)[:, None]).astype(np.float32)
        left, right = s + np.flatnonzero(side[s:e] & 1), s + np.flatnonzero(side[s:e] & 2)
        alone = (side[s] == 3).item()  # one block that meets itself
        band = int(met[s] >> 32) >> search.bits
        for p in range(0, len(left), TILE):
            for q in range(p if alone else 0, len(right), TILE):  # tiles of one block meet once
                a, b = left[p : p + TILE], right[q : q + TILE]
                x, y = np.nonzero(low[a - begin] @ low[b - begin].T > search.tau - slack)
                x, y = a[x], b[y]
                new = ids[x] < ids[y] if alone and p == q else ids[x] != ids[y]
                x, y = x[new], y[new]
                if not len(x):
                    continue
                new = (code[x] == code[y]).argmax(axis=1) == band
                x, y = x[new], y[new]
                cos = _cosines(m, x - begin, y - begin, norm)
                above = cos > search.tau
                found.append((ids[x[above]], ids[y[above]], cos[above]))
    x, y, cos = [np.concatenate(c) for c in zip(*found)] if found else [np.array([], dtype=np.int64)] * 2 + [np.array([])]
    return pa.RecordBatch.from_arrays([pa.array(c) for c in (np.minimum(x, y), np.maximum(x, y), cos)], ["a", "b", "cosine"])


def _mean_cosine(packed: DataFrame, size: int, n: int) -> float:
    """Mean cosine of two vectors drawn at random: the squared length of the mean of all unit vectors."""

    def add(batches):
        total = np.zeros(size)
        for batch in batches:
            for start in range(0, len(batch), 4 * BLOCK):
                m = _dense(batch.column(0).slice(start, 4 * BLOCK), size)
                norm = np.sqrt((m * m).sum(axis=1))
                total += (m / np.where(norm > 0, norm, 1.0)[:, None]).sum(axis=0)
        yield pa.RecordBatch.from_arrays([pa.array([total.tolist()], pa.list_(pa.float64()))], ["total"])

    summed = packed.select("v").mapInArrow(add, "total array<double>").select(F.posexplode("total").alias("at", "x")).groupBy("at").agg(F.sum("x").alias("x"))
    return float(sum((r.x / n) ** 2 for r in summed.collect()))  # a row for each number of a vector


def _place_kind(size: int) -> np.dtype:
    return np.dtype(np.uint8 if size <= 256 else np.uint16 if size <= 65536 else np.uint32)


def _packed_batches(batches):
    for batch in batches:
        if len(batch):
            size = len(batch.column(1)[0])
            yield pa.RecordBatch.from_arrays([batch.column(0), _pack(batch.column(1)), pa.array(np.full(len(batch), size, dtype=np.int32))], ["id", "v", "size"])


def _pack(v: pa.Array) -> pa.Array:
    """Vectors as bytes: a flag, the places that are not zero, and their values, of a byte each where all are whole and small."""
    m = np.asarray(v.flatten(), dtype=np.float64).reshape(len(v), -1)
    row, place = np.nonzero(m)
    value = m[row, place]
    small = bool(((value == np.floor(value)) & (value >= 0) & (value < 256)).all())
    place, value = place.astype(_place_kind(m.shape[1])), value.astype(np.uint8 if small else np.float64)
    ends = np.cumsum(np.bincount(row, minlength=len(m))).tolist()
    return pa.array([bytes([small]) + place[s:e].tobytes() + value[s:e].tobytes() for s, e in zip([0, *ends], ends)], pa.binary())


def _dense(packed: pa.Array, size: int) -> np.ndarray:
    """Packed vectors of ``size`` numbers as a matrix."""
    m, kind = np.zeros((len(packed), size)), _place_kind(size)
    if not len(packed):
        return m
    offsets = np.frombuffer(packed.buffers()[1], dtype=np.int32)[packed.offset : packed.offset + len(packed) + 1].astype(np.int64)
    raw = np.frombuffer(packed.buffers()[2], dtype=np.uint8) if packed.buffers()[2] else np.array([], dtype=np.uint8)
    flags = raw[offsets[:-1]]
    for small in (0, 1):
        rows = np.flatnonzero(flags == small)
        value = np.dtype(np.uint8 if small else np.float64)
        n = (offsets[rows + 1] - offsets[rows] - 1) // (kind.itemsize + value.itemsize)
        if not n.sum():
            continue
        row, begin = np.repeat(rows, n), offsets[rows] + 1
        at = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        place = (np.repeat(begin, n) + at * kind.itemsize)[:, None] + np.arange(kind.itemsize)
        number = (np.repeat(begin + n * kind.itemsize, n) + at * value.itemsize)[:, None] + np.arange(value.itemsize)
        m[row, raw[place].view(kind).ravel()] = raw[number].view(value).ravel()
    return m


def _cosines(m: np.ndarray, x: np.ndarray, y: np.ndarray, norm: np.ndarray) -> np.ndarray:
    """Cosines of the pairs of rows at the places ``x`` and ``y``, given all lengths; 0 for a vector of zeros."""
    dot = np.concatenate([np.einsum("ij,ij->i", m[x[i : i + 4 * BLOCK]], m[y[i : i + 4 * BLOCK]]) for i in range(0, max(1, len(x)), 4 * BLOCK)])
    scale = norm[x] * norm[y]
    return np.where(scale > 0, dot / np.where(scale > 0, scale, 1.0), 0.0)


def keep_best(scored: DataFrame, pairs: DataFrame, key: str = "tu_id", score: str = "score", max_rounds: int = 200) -> DataFrame:
    """(key) of the units that stay: greedy by score (ties: smaller key) with respect to the given close pairs.

    Each pair is one link, from the better unit to the worse. A round joins the links by either end; only the number of
    undecided links reaches the driver.
    """
    rank = scored.select(F.col(key).alias("id"), F.struct((-F.col(score)).alias("s"), F.col(key).alias("k")).alias("r"))
    side = lambda c: rank.select(F.col("id").alias(c), F.col("r").alias(f"r{c}"))
    ranked = pairs.select("a", "b").join(side("a"), "a").join(side("b"), "b")
    first = F.col("ra") < F.col("rb")
    links = materialize(ranked.select(F.when(first, F.col("a")).otherwise(F.col("b")).alias("x"), F.when(first, F.col("b")).otherwise(F.col("a")).alias("y")), "links")
    gone = None
    for _ in range(max_rounds):
        if not links.take(1):
            break
        worse = links.select(F.col("y").alias("x")).distinct()  # units with a better undecided neighbour; the others stay
        dropped = materialize(links.join(worse, "x", "left_anti").select(F.col("y").alias("d")).distinct(), "dropped")
        gone = dropped if gone is None else gone.unionByName(dropped)
        rest = links.join(dropped.withColumnRenamed("d", "x"), "x", "left_anti").join(dropped.withColumnRenamed("d", "y"), "y", "left_anti")
        links = materialize(rest, "links")
    else:
        raise RuntimeError("diversity rounds did not settle")
    ids = scored.select(key)
    return ids if gone is None else ids.join(gone.withColumnRenamed("d", key), key, "left_anti")


def diversify(scored: DataFrame, vectors: DataFrame, tau: float, key: str = "tu_id", score: str = "score", vec_key: str = "tu_id", vec: str = "vec", method: str = "lsh", window: int = 5, range_rows: int = 100_000) -> DataFrame:
    """Units that stay. ``exact`` and ``lsh`` differ in how close pairs are found; ``window`` drops a unit that is too
    close to one of the ``window`` units ranked just before it."""
    if method in ("exact", "lsh"):
        find = close_pairs_exact if method == "exact" else close_pairs_lsh
        kept = keep_best(scored, find(vectors, tau, vec_key, vec), key, score)
        return scored.join(kept, key, "left_semi")
    if method != "window":
        raise ValueError(f"unknown method {method}")
    # ranks come from ranges of scores and keys, so equal scores do not meet in one task; ranges then share their edges
    parts = max(1, -(-scored.count() // range_rows))
    ranged = scored.select(key, score).repartitionByRange(parts, F.desc(score), F.asc(key)).withColumn("_part", F.spark_partition_id())
    ranged = materialize(ranged, "ranged")
    sizes = sorted((r["_part"], r["count"]) for r in ranged.groupBy("_part").count().collect())  # a row for each range
    before, total = F.lit(0), 0
    for p, n in sizes:
        before = F.when(F.col("_part") == p, F.lit(total)).otherwise(before)
        total += n
    place = F.row_number().over(Window.partitionBy("_part").orderBy(F.desc(score), key)) - 1 + before
    both = ranged.select(key, place.alias("_rank")).join(vectors.select(F.col(vec_key).alias(key), F.col(vec).alias("_v")), key, "left")
    own = F.floor(F.col("_rank") / range_rows)
    later = F.floor((F.col("_rank") + window) / range_rows)
    shared = materialize(both.select(key, "_rank", "_v", own.alias("_own"), F.explode(F.sequence(own, later)).alias("_range")), "edges")
    order = Window.partitionBy("_range").orderBy("_rank")
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    close = F.lit(False)
    for k in range(1, window + 1):
        previous = F.lag("_v", k).over(order)
        cosine = F.try_divide(dot(F.col("_v"), previous), F.sqrt(dot(F.col("_v"), F.col("_v")) * dot(previous, previous)))
        close = close | F.coalesce(cosine > tau, F.lit(False))
    kept = shared.withColumn("_close", close).filter(~F.col("_close") & (F.col("_range") == F.col("_own"))).select(key)
    return scored.join(kept, key, "left_semi")


def dedupe_pairs(units: DataFrame, score: str | None = None) -> DataFrame:
    """One unit of those whose sides are equal after lower-casing and white-space folding: the one of the highest
    ``score`` (ties and no score: the smallest tu_id).

    Partial aggregation on a digest; texts are not shuffled.
    """
    fold = lambda c: F.trim(F.regexp_replace(F.lower(text(c)), r"\s+", " "))
    digest = F.md5(F.concat(fold("src"), F.lit("\u0001"), fold("tgt")))
    order = F.struct(*([(-F.coalesce(F.col(score), F.lit(float("-inf")))).alias("s")] if score else []), F.col("tu_id").alias("k"))
    kept = units.select(digest.alias("d"), order.alias("o")).groupBy("d").agg(F.min("o").alias("o"))
    return units.join(kept.select(F.col("o.k").alias("tu_id")), "tu_id", "left_semi")


def nearest_cosine(pairs: DataFrame, n_units: int) -> DataFrame:
    """Mean, over units with a close pair, of the highest cosine to another unit; and their share of all units."""
    both = pairs.select(F.col("a").alias("x"), "cosine").unionByName(pairs.select(F.col("b").alias("x"), "cosine"))
    top = both.groupBy("x").agg(F.max("cosine").alias("c"))
    return top.agg(F.count("*").alias("with_close"), F.avg("c").alias("mean_nearest_cosine"), (F.count("*") / F.lit(max(n_units, 1))).alias("share_with_close"))
