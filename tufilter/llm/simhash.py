"""SimHash near-duplicates found by covering locality-sensitive hashing.

Fingerprints: a text's A-Z are lower-cased, its words are runs without ASCII white space, its shingles are ``width``
consecutive words joined by one space (repeats included; a shorter text is one shingle, no words give fingerprint 0).
A bit of the 64-bit fingerprint is set if it is set in more than half of the shingles' XXH64 values (seed 42).

Links: two fingerprints within ``radius`` differing bits are linked. Every bit position gets a non-zero vector of
radius + 1 bits; for each non-zero vector v there is a mask that keeps the positions whose vector has an odd product
with v. Any ``radius`` positions miss a common v, so two fingerprints within the radius agree under at least one of the
2^(radius + 1) - 1 masks: no pair is lost. Only distinct fingerprints are compared. Groups of equal masked values with
two members are decided by an expression; groups up to ``group_limit`` are compared in memory and give a spanning
forest, never all pairs; a larger group is masked again over the bits its mask left free. Three such levels leave at
most 2^7 distinct members, so every group is bounded for the default radius and nothing is capped.

Scale: texts are read once, narrow; what is shuffled is a few masked 8-byte values per distinct fingerprint.

Nulls and edge cases: a null or empty text has fingerprint 0 and links like any other; a null id has a fingerprint and
a component, but is never the smallest id (a component of null ids alone has a null component); repeated rows stay
repeated; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tufilter.llm.common import give_back, map_arrow, materialize
from tufilter.llm.components import connected_components

SEED = 42
BITS = 64


def shingle_hashes(text: str | None, width: int) -> list[int]:
    words = (text or "").encode("utf-8", "replace").lower().split()  # bytes: both touch ASCII only
    if not words:
        return []
    digest = xxhash.xxh64_intdigest
    whole = b" ".join(words)
    if len(words) <= width:
        return [digest(whole, SEED)]
    sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    ends = np.cumsum(sizes + 1) - 1
    starts = ends - sizes
    return [digest(whole[s:e], SEED) for s, e in zip(starts[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist())]


TOGETHER = 16_384  #: hashes whose bits are counted together; a longer text is alone


def fingerprints(texts: list[str | None], width: int) -> np.ndarray:
    """Signed 64-bit fingerprints. A hash takes about 600 bytes while its bits are counted, so few are at hand at once."""
    out, waiting, held = [], [], 0
    for t in texts:
        hashes = shingle_hashes(t, width)
        if waiting and held + len(hashes) > TOGETHER:
            out.append(_majorities(waiting))
            waiting, held = [], 0
        waiting.append(hashes)
        held += len(hashes)
    return np.concatenate([*out, _majorities(waiting)])


def _majorities(per_text: list[list[int]]) -> np.ndarray:
    sizes = np.array([len(h) for h in per_text], dtype=np.int64)
    out = np.zeros(len(per_text), dtype=np.uint64)
    full = np.flatnonzero(sizes)
    if len(full):
        flat = np.array([h for hs in per_text for h in hs], dtype=np.uint64)
        bits = np.unpackbits(flat.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        begin = (np.cumsum(sizes) - sizes)[full]
        ones = np.add.reduceat(bits, begin, axis=0, dtype=np.int64)
        packed = np.packbits((2 * ones > sizes[full][:, None]).astype(np.uint8), axis=1, bitorder="little")
        out[full] = np.ascontiguousarray(packed).view("<u8").ravel()
    return out.view(np.int64)


def add_fingerprint(docs: DataFrame, width: int = 3) -> DataFrame:
    """(doc_id, fp): one narrow pass over whole texts."""

    def make():
        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts = batch.column(batch.schema.names.index("text")).to_pylist()
            return pa.RecordBatch.from_arrays([batch.column(batch.schema.names.index("doc_id")), pa.array(fingerprints(texts, width))], ["doc_id", "fp"])

        return each

    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "doc_id bigint, fp bigint", "text")


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def covering_masks(radius: int, fixed: int = 0) -> list[int]:
    """Masks that all keep the bits in ``fixed`` and, over the other bits, cover every set of ``radius`` positions."""
    free = [i for i in range(BITS) if not fixed >> i & 1]
    kinds = (1 << (radius + 1)) - 1
    out = []
    for v in range(1, kinds + 1):
        mask = fixed
        for n, i in enumerate(free):
            if ((n % kinds + 1) & v).bit_count() & 1:
                mask |= 1 << i
        out.append(mask)
    return out


def _keyed(fps: DataFrame, masks: list[int]) -> DataFrame:
    """One row per fingerprint and mask: table number and masked value."""
    pairs = F.array(*[F.struct(F.lit(n).alias("n"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("key")) for n, m in enumerate(masks)])
    return fps.select("fp", F.explode(pairs).alias("p")).select("fp", F.col("p.n").alias("table"), F.col("p.key").alias("key"))


def _rekeyed(rows: DataFrame, refined: list[tuple[int, int]]) -> DataFrame:
    """Rows of hot groups under the finer masks of their table: the place in ``refined`` is the new table number.

    One join, however many tables are hot; there are at most 15 masks for each of 15 or 225 tables.
    """
    masks = rows.sparkSession.createDataFrame([(t, n, _signed(m)) for n, (t, m) in enumerate(refined)], "table int, finer int, mask bigint")
    return rows.join(F.broadcast(masks), "table").select("fp", F.col("finer").alias("table"), F.col("fp").bitwiseAND(F.col("mask")).alias("key"))


def forest(values: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Links within the radius that connect what all such links connect, at most one fewer than the values."""
    x = values.view(np.uint64)
    label = np.arange(len(x))
    out = []
    for i in range(len(x) - 1):
        near = np.flatnonzero(np.bitwise_count(x[i + 1 :] ^ x[i]) <= radius) + i + 1
        near = near[label[near] != label[i]]
        while len(near):
            j = int(near[0])
            out.append((int(values[i]), int(values[j])))
            label[label == label[j]] = label[i]
            near = near[label[near] != label[i]]
    return out


def _forests(groups: DataFrame, radius: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            links = [e for v in batch.column(0) for e in forest(np.asarray(v.values, dtype=np.int64), radius)]
            a, b = zip(*links) if links else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])
        give_back()

    return groups.select("fps").mapInArrow(run, "a bigint, b bigint")


def near_links(fps: DataFrame, radius: int = 3, group_limit: int = 1024) -> DataFrame:
    """Links (a, b) between distinct fingerprints (column fp) that connect exactly what all pairs within the radius do."""
    masks = covering_masks(radius)
    keyed = _keyed(fps, masks)
    levels = [masks]
    found: list[DataFrame] = []
    # a group of the third level agrees in all but a few bits, so it is small whatever the data
    while True:
        last = len(levels) == 3
        counted = materialize(
            keyed.groupBy("table", "key").agg(F.count("*").alias("n"), F.min("fp").alias("a"), F.max("fp").alias("b")).filter("n > 1"), "masked"
        )
        found.append(counted.filter((F.col("n") == 2) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius)).select("a", "b"))
        middle = counted.filter(F.col("n") > 2) if last else counted.filter((F.col("n") > 2) & (F.col("n") <= group_limit))
        groups = keyed.join(middle.select("table", "key"), ["table", "key"]).groupBy("table", "key").agg(F.collect_list("fp").alias("fps"))
        found.append(_forests(groups, radius))
        hot = counted.filter(F.col("n") > group_limit)
        if last or not hot.take(1):
            break
        rows = materialize(keyed.join(hot.select("table", "key"), ["table", "key"]).select("fp", "table"), "hot")
        tables = [r[0] for r in hot.select("table").distinct().collect()]  # at most as many as there are masks
        refined = [(t, m) for t in sorted(tables) for m in covering_masks(radius, fixed=levels[-1][t])]
        keyed = _rekeyed(rows, refined)
        levels.append([m for _, m in refined])
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    return out


def near_duplicates(docs: DataFrame, width: int = 3, radius: int = 3, group_limit: int = 1024) -> DataFrame:
    """(doc_id, fp, component_id): component_id is the smallest doc_id that links can reach, itself included."""
    marked = materialize(add_fingerprint(docs, width), "fingerprints")
    classes = materialize(marked.groupBy("fp").agg(F.min("doc_id").alias("rep")), "classes")
    parts = materialize(connected_components(near_links(classes, radius, group_limit)), "parts")
    lowest = materialize(parts.join(classes.withColumnRenamed("fp", "node"), "node").groupBy("root").agg(F.min("rep").alias("component_id")), "lowest")
    linked = materialize(parts.join(lowest, "root").select(F.col("node").alias("fp"), "component_id"), "linked")
    named = materialize(classes.join(linked, "fp", "left").select("fp", F.coalesce("component_id", "rep").alias("component_id")), "named")
    return marked.join(named, "fp").select("doc_id", "fp", "component_id")


def hex_fingerprint(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def drop_near_duplicates(docs: DataFrame, width: int = 3, radius: int = 3) -> DataFrame:
    """One document of each component stays, the one with the smallest id; rows that repeat an id count as one.

    Rows without an id take no part and stay.
    """
    return keep_smallest(docs, lambda known: near_duplicates(known, width, radius))


def keep_smallest(docs: DataFrame, find: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """``docs`` without the documents whose ``component_id``, as ``find`` gives it, is another's id."""
    known = docs.filter(F.col("doc_id").isNotNull())
    groups = find(known.select("doc_id", "text"))
    mine = "kept_" + uuid.uuid4().hex  # a name that no column of docs has
    stay = groups.filter(F.col("doc_id") == F.col("component_id")).groupBy(F.col("doc_id").alias(mine)).agg(F.count("*").alias("n"))
    stay = materialize(stay, "stay")

    def kept(ids: DataFrame) -> DataFrame:
        # a hash join: texts are shuffled once and not sorted
        return known.join(ids.select(mine).hint("shuffle_hash"), known["doc_id"] == F.col(mine), "left_semi")

    out = kept(stay.filter("n = 1"))
    if stay.filter("n > 1").take(1):  # rows that repeat an id
        out = out.unionByName(kept(stay.filter("n > 1")).dropDuplicates(["doc_id"]))
    return out.unionByName(docs.filter(F.col("doc_id").isNull()))
