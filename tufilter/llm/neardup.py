"""Near-duplicates by the exact Jaccard similarity of word shingles (every pair of at least 0.8 is found), and by SimHash.

``simhash_classes`` links texts whose SimHash fingerprints are within the radius (``simhash``: covering masks, no pair
lost) and, for what that radius misses, texts whose shingle sets are similar enough: both kinds of links enter one graph.
``near_classes`` takes the second kind only.

Shingles: words as in ``simhash`` (A-Z lower-cased, cut at ASCII white space), ``width`` consecutive words; a shorter
text is one shingle; repeats count once. Two texts are linked if their sets share at least ``SIMILAR`` of their union.

Search: equal sets are one class, and classes are compared from here on. All sets are sorted by one order of the
shingles. A set of n shingles has to share at least 0.8 n with a partner, so the first n - ceil(0.8 n) + 1 of two linked
sets share a shingle, and at the first shared one enough of both sets is left. The order puts shingles last that occur in
many documents, by counts over all documents in ``SLOTS`` hash slots; any order gives the same links, so a slot that two
shingles share costs time only. Classes of like size that share leading shingles, directly or through others, are a
cluster. The whole sets of a cluster are compared in memory, all pairs at once by products of their shingle matrix, and
what comes out is a spanning forest of the links, never all pairs. A cluster over ``block`` classes is cut by size
(linked sets differ in size by a quarter at most, so only neighbouring size classes meet) and into blocks; every pair of
blocks that can hold a link is one group, so a group in memory is bounded at any size of the cluster.

What is shuffled: the numbers of leading shingles, and once the whole sets of classes that share one (in a cluster over
``block`` once for each block they meet).

Nulls and edge cases: texts without words are equal to each other; repeated rows stay repeated in ``near_classes``; rows
without an id take no part.
"""

from __future__ import annotations

import hashlib
import math
import zlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tufilter.llm import simhash
from tufilter.llm.common import checked_broadcast, give_back, map_arrow, materialize, slices, small_batches
from tufilter.llm.components import connected_components

SIMILAR = (4, 5)  #: least similarity, as a fraction
SLOTS = 1 << 23  #: hash slots in which shingles are counted
SLOT_BLOCK = 1 << 15
CROWD = 512  #: classes that share a leading shingle and are compared by their sizes and places at once
BLOCK_SHINGLES = 200_000  #: shingles of a block, about
PICK = 1 << 18  #: hash buckets by which texts are picked before they are shuffled
_MIX = np.uint64(0x9E3779B97F4A7C15)


class Shingler:
    """Sets of 64-bit shingle numbers; the hash of a word is made once for as long as it is remembered."""

    def __init__(self, width: int, remember: int = 100_000):
        self.width, self.remember = width, remember
        self.words: dict[bytes, int] = {}

    def numbers(self, words: list[bytes]) -> np.ndarray:
        known = self.words
        if len(known) > self.remember:
            known.clear()
        for w in set(words).difference(known):
            known[w] = xxhash.xxh64_intdigest(w, 7)
        return np.fromiter(map(known.__getitem__, words), dtype=np.uint64, count=len(words))

    def __call__(self, texts: list[str | None]) -> list[np.ndarray]:
        out = []
        for t in texts:
            words = (t or "").encode("utf-8", "replace").lower().split()  # bytes: both touch ASCII only
            h = self.numbers(words)
            size = min(self.width, len(h))
            if size:
                rows = len(h) - size + 1
                mixed = np.full(rows, size, dtype=np.uint64)
                for k in range(size):
                    mixed = mixed * _MIX + h[k : k + rows]
                mixed ^= mixed >> np.uint64(31)
                h = mixed * _MIX
            out.append(np.unique(h).view(np.int64))
        return out


def set_digest(s: np.ndarray) -> int:
    return int.from_bytes(hashlib.md5(s.tobytes(), usedforsecurity=False).digest()[:8], "little", signed=True)


def _lists(parts: list[np.ndarray]) -> pa.ListArray:
    ends = pa.array(np.cumsum([0, *map(len, parts)]).astype(np.int32))
    return pa.ListArray.from_arrays(ends, pa.array(np.concatenate([*parts, np.zeros(0, dtype=np.int64)])))


def _sets(docs: DataFrame, width: int) -> DataFrame:
    """``docs`` with text replaced by its set, shingles, and the set's digest."""
    names = [c for c in docs.columns if c != "text"]
    schema = ", ".join([f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in names] + ["digest bigint, shingles array<bigint>"])

    def make():
        shingles = Shingler(width)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            at = batch.schema.names.index
            sets = shingles(batch.column(at("text")).to_pylist())
            return pa.RecordBatch.from_arrays([*[batch.column(at(c)) for c in names], pa.array([set_digest(s) for s in sets], pa.int64()), _lists(sets)], [*names, "digest", "shingles"])

        return each

    return map_arrow(docs, make, schema, "text")


def _slot(h: np.ndarray) -> np.ndarray:
    return (h.view(np.uint64) >> np.uint64(64 - SLOTS.bit_length() + 1)).astype(np.int64)


def _ranks(docs: DataFrame, width: int) -> np.ndarray:
    """Rank from 0 to 65,535 of each slot by how many sets have a shingle of it, over all documents.

    A task counts up to 255 and sends its counts in compressed blocks; they are added in two steps, so no step holds
    many tasks.
    """
    texts = docs.select("text", F.spark_partition_id().alias("part"))

    def count(batches):
        total, part, shingles, waiting = np.zeros(SLOTS, dtype=np.uint16), 0, Shingler(width), []

        def flush():
            slot, often = np.unique(_slot(np.concatenate([*waiting, np.zeros(0, dtype=np.int64)])), return_counts=True)
            total[slot] = np.minimum(total[slot] + often, 255)
            waiting.clear()

        for batch in batches:
            part = batch.column(1)[0].as_py() if len(batch) else part
            for piece in slices(batch, "text"):
                waiting += shingles(piece.column(0).to_pylist())
                if sum(map(len, waiting)) > 1_000_000:
                    flush()
        flush()
        blocks = total.astype(np.uint8).reshape(-1, SLOT_BLOCK)
        some = np.flatnonzero(blocks.any(axis=1))
        shingles.words.clear()
        give_back()
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array([part // 512] * len(some), pa.int32()), pa.array([zlib.compress(blocks[b].tobytes(), 1) for b in some], pa.binary())], ["block", "part", "counts"])

    def add(kind):
        def run(table: pa.Table) -> pa.Table:
            total = np.zeros(SLOT_BLOCK, dtype=np.int64)
            for c in table["counts"]:
                total += np.frombuffer(zlib.decompress(c.as_py()), dtype=kind)
            total = np.minimum(total, 2**31 - 1).astype(np.int32)
            return pa.table({"block": table["block"][:1], "part": table["part"][:1], "counts": pa.array([zlib.compress(total.tobytes(), 1)], pa.binary())})

        return run

    small_batches(docs.sparkSession)
    schema = "block int, part int, counts binary"
    first = texts.mapInArrow(count, schema).groupBy("block", "part").applyInArrow(add(np.uint8), schema)
    out = np.zeros((SLOTS // SLOT_BLOCK, SLOT_BLOCK), dtype=np.int32)
    for r in first.groupBy("block").applyInArrow(add(np.int32), schema).select("block", "counts").toLocalIterator():
        out[r.block] = np.frombuffer(zlib.decompress(r.counts), dtype=np.int32)
    counts = out.ravel()
    steps = np.unique(np.r_[np.sort(counts[:: SLOTS >> 20])[::32], counts.max()])  # 32,769 at most
    return np.searchsorted(steps, counts).astype(np.uint16)


def _leading(docs: DataFrame, width: int, ranks: np.ndarray, simhash_width: int) -> DataFrame:
    """(doc_id, fp, node, n, lead): the SimHash fingerprint, the set's digest, its size, its leading shingles in the order."""
    shared = checked_broadcast(docs.sparkSession, ranks, ranks.nbytes, "the ranks of shingles")
    up, down = SIMILAR

    def make():
        often, shingles = shared.value, Shingler(width)

        def first(h: np.ndarray) -> np.ndarray:
            return h[np.argsort(often[_slot(h)], kind="stable")[: len(h) - -(-up * len(h) // down) + 1]] if len(h) else h

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts = batch.column(1).to_pylist()
            sets = shingles(texts)
            made = [pa.array(simhash.fingerprints(texts, simhash_width)), pa.array([set_digest(s) for s in sets], pa.int64()), pa.array(list(map(len, sets)), pa.int32()), _lists([first(s) for s in sets])]
            return pa.RecordBatch.from_arrays([batch.column(0), *made], ["doc_id", "fp", "node", "n", "lead"])

        return each

    return map_arrow(docs.select("doc_id", "text"), make, "doc_id bigint, fp bigint, node bigint, n int, lead array<bigint>", "text")


def shared_counts(sets: list[np.ndarray], dense: int = 12) -> np.ndarray:
    """How many members each two of the sets share: rare members add up by pairs of owners, frequent ones by products."""
    rows = len(sets)
    owner = np.repeat(np.arange(rows), [len(s) for s in sets])
    _, member, often = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    order = np.argsort(member, kind="stable")
    owner, begin = owner[order], np.cumsum(often) - often
    out = np.zeros((rows, rows), dtype=np.int64)
    for d in np.unique(often[(often > 1) & (often <= dense)]).tolist():
        own = owner[begin[often == d][:, None] + np.arange(d)]
        pair = (own[:, :, None] * rows + own[:, None, :]).ravel()
        out += np.bincount(pair, minlength=rows * rows).reshape(rows, rows)
    many = np.flatnonzero(often > dense)
    for at in range(0, len(many), 2048):
        part = many[at : at + 2048]
        x = np.zeros((rows, len(part)), dtype=np.float32)
        for c, m in enumerate(part.tolist()):
            x[owner[begin[m] : begin[m] + often[m]], c] = 1.0
        out += (x @ x.T).astype(np.int64)  # counts up to 2048 are exact
    return out


def similar(sets: list[np.ndarray]) -> np.ndarray:
    """Which pairs of sets are similar enough."""
    up, down = SIMILAR
    n = np.array([len(s) for s in sets], dtype=np.int64)
    return (up + down) * shared_counts(sets) >= up * (n[:, None] + n[None, :])


def forest(nodes: np.ndarray, near: np.ndarray) -> tuple[list[int], list[int]]:
    """Links of nodes to others that connect what all pairs in the matrix ``near`` do, fewer than there are nodes."""
    left = np.ones(len(nodes), dtype=bool)
    a, b = [], []
    for i in range(len(nodes)):
        front = [i] if left[i] else []
        left[i] = False
        while front:
            at = front.pop()
            new = np.flatnonzero(near[at] & left)
            if len(new):
                left[new] = False
                a += [int(nodes[at])] * len(new)
                b += nodes[new].tolist()
                front += new.tolist()
    return a, b


def _table(a: list[int], b: list[int]) -> pa.Table:
    return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})


def _compare(table: pa.Table) -> pa.Table:
    links = forest(np.asarray(table["node"].combine_chunks()), similar([np.asarray(s.values) for s in table["shingles"].combine_chunks()]))
    if len(table) > 64:
        give_back()
    return _table(*links)


def _meet(table: pa.Table) -> pa.Table:
    """Links that connect the pairs that are possible by size and place, for each token of a table."""
    up, down = SIMILAR
    order = np.argsort(np.asarray(table["token"].combine_chunks()), kind="stable")
    token, node, n, at = (np.asarray(table[c].combine_chunks())[order] for c in ("token", "node", "n", "at"))
    n, rest = n.astype(np.int64), (n - at).astype(np.int64)
    cuts = np.flatnonzero(np.diff(token)) + 1
    a, b = [], []
    for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), len(token)]):
        x, r = n[lo:hi], rest[lo:hi]
        near = ((up + down) * np.minimum(r[:, None], r[None, :]) >= up * (x[:, None] + x[None, :])) & (down * np.minimum(x[:, None], x[None, :]) >= up * np.maximum(x[:, None], x[None, :]))
        more = forest(node[lo:hi], near)
        a += more[0]
        b += more[1]
    return _table(a, b)


def _possible():
    """Whether the two sets of a group of ``_met``, whose first shared shingle is the group's, can be similar enough."""
    up, down = SIMILAR
    return ((up + down) * F.col("rest") >= up * (F.col("short") + F.col("long"))) & (down * F.col("short") >= up * F.col("long"))


def _met(leading: DataFrame) -> DataFrame:
    """(token, c, x, y, short, long, rest) of leading shingles of several nodes: rows, the smallest and largest node, size,
    and least number of shingles from the token on. All are plain numbers, so they are aggregated in place by hash."""
    found = leading.groupBy("token").agg(
        F.count("*").alias("c"), F.min("node").alias("x"), F.max("node").alias("y"), F.min("n").alias("short"), F.max("n").alias("long"), F.min(F.col("n") - F.col("at")).alias("rest")
    )
    return found.filter("x <> y")


def near_links(marked: DataFrame, docs: DataFrame, width: int, block: int = 256) -> DataFrame:
    """Links (a, b) between nodes of ``marked`` (as ``_leading`` gives them) that connect what all similar pairs do."""
    size_class = lambda n: F.floor(F.log(n) / F.lit(math.log(SIMILAR[1] / SIMILAR[0]) * (1 + 1e-9))).cast("int")
    leading = marked.select("node", "n", F.posexplode("lead").alias("at", "token"))
    met = materialize(_met(leading), "met")
    pairs = met.filter((F.col("c") == 2) & _possible())
    crowds = leading.join(met.filter("c > 2").select("token", "c"), "token").select("token", "c", "node", "n", "at").distinct()
    crowds = materialize(crowds, "crowds")
    parts = F.lit(1 + crowds.count() // 5_000)
    few = crowds.filter(F.col("c") <= CROWD).withColumn("part", F.pmod(F.xxhash64("token"), parts)).select("part", "token", "node", "n", "at")
    few = few.groupBy("part").applyInArrow(_meet, "a bigint, b bigint")
    # in larger crowds sets of one size class join through the smallest node, neighbouring classes through theirs
    many = crowds.filter(F.col("c") > CROWD).select("token", "node", size_class("n").alias("level"))
    low = many.groupBy("token", "level").agg(F.min("node").alias("low"))
    inside = many.join(low, ["token", "level"]).select(F.col("node").alias("a"), F.col("low").alias("b"))
    across = low.join(low.select("token", (F.col("level") - 1).alias("level"), F.col("low").alias("next")), ["token", "level"]).select(F.col("low").alias("a"), F.col("next").alias("b"))
    edges = pairs.select(F.col("x").alias("a"), F.col("y").alias("b")).unionByName(few).unionByName(inside).unionByName(across)
    clusters = materialize(connected_components(edges.filter("a <> b").distinct()).select("node", F.col("root").alias("g")), "clusters")
    groups = materialize(marked.select("node", "n").join(clusters, "node").groupBy("node", "g").agg(F.min("n").alias("n")), "groups")

    # groups that fit a block stay whole; others are cut by size class, and classes into blocks
    total = groups.groupBy("g").agg(F.count("*").alias("rows"), F.sum("n").alias("held"))
    whole = (F.col("rows") <= block) & (F.col("held") <= BLOCK_SHINGLES)
    sized = groups.join(total.select("g", whole.alias("whole")), "g").withColumn("level", F.when(F.col("whole"), F.lit(0)).otherwise(size_class("n"))).drop("whole")
    blocks = sized.groupBy("g", "level").agg(F.greatest(F.ceil(F.count("*") / block), F.ceil(F.sum("n") / BLOCK_SHINGLES)).cast("int").alias("k"))
    blocks = materialize(blocks, "blocks")

    cut = sized.join(blocks, ["g", "level"])
    for name, step in (("over", 1), ("under", -1)):  # numbers of blocks in the next size classes
        cut = cut.join(blocks.select("g", (F.col("level") - step).alias("level"), F.col("k").alias(name)), ["g", "level"], "left")
    own = F.when(F.col("k") > 1, F.pmod(F.xxhash64("node", F.lit(7)), F.col("k")).cast("int")).otherwise(F.lit(0))
    others = lambda k: F.sequence(F.lit(0), F.col(k) - 1)
    # a group is a pair of blocks, named by level and number of the lower and the upper one
    pair = lambda low, i, high, j: F.struct(low.alias("low"), i.cast("int").alias("i"), high.alias("high"), j.cast("int").alias("j"))
    at, next_, before = F.col("level"), F.col("level") + 1, F.col("level") - 1
    alone = F.transform(F.filter(others("k"), lambda o: (F.col("k") == 1) | (o != F.col("own"))), lambda o: pair(at, F.least("own", o), at, F.greatest("own", o)))
    above = F.when(F.col("over") > 0, F.transform(others("over"), lambda o: pair(at, F.col("own"), next_, o)))
    below = F.when(F.col("under") > 0, F.transform(others("under"), lambda o: pair(before, o, at, F.col("own"))))
    meets = F.flatten(F.filter(F.array(alone, above, below), lambda m: m.isNotNull()))
    dealt = cut.withColumn("own", own).select("node", F.explode(meets).alias("p"), "g").groupBy("node").agg(F.collect_list(F.struct("g", "p")).alias("meets"))

    # one text of each class that takes part: picked by hash buckets of ids (a bounded table) before the shuffle
    reps = marked.select("node", "doc_id").join(clusters.select("node"), "node").groupBy("node").agg(F.min("doc_id").alias("doc_id"))
    reps = materialize(reps.join(dealt, "node"), "reps")
    place = lambda c: F.pmod(F.xxhash64(c), F.lit(PICK)).cast("int")
    picked = docs.withColumn("place", place("doc_id")).join(F.broadcast(reps.select(place("doc_id").alias("place")).distinct()), "place", "left_semi").drop("place")
    # rows that repeat an id can hold another text: the digest tells
    sets = _sets(picked.join(reps, "doc_id").select("node", "meets", "text"), width).filter("digest = node")
    rows = sets.select("node", "shingles", F.explode("meets").alias("m")).select("m.g", "m.p", "node", "shingles")
    return materialize(rows.groupBy("g", "p").applyInArrow(_compare, "a bigint, b bigint").distinct(), "found")


def simhash_links(marked: DataFrame, radius: int) -> DataFrame:
    """Links (a, b) between nodes of ``marked`` (with fp) that connect what all fingerprints within the radius do."""
    held = materialize(marked.groupBy("fp").agg(F.min("node").alias("low"), F.max("node").alias("high")), "fingerprints")
    near = materialize(simhash.near_links(held.select("fp"), radius), "near-fingerprints")
    side = lambda c: held.select(F.col("fp").alias(c), F.col("low").alias(f"low_{c}"))
    across = near.join(side("a"), "a").join(side("b"), "b").select(F.col("low_a").alias("a"), F.col("low_b").alias("b"))
    # sets that share a fingerprint
    several = held.filter("low <> high").select("fp", "low")
    inside = marked.select("fp", "node").join(several, "fp").select(F.col("node").alias("a"), F.col("low").alias("b"))
    return across.unionByName(inside).filter("a <> b").distinct()


def near_classes(docs: DataFrame, width: int = 5, block: int = 256) -> DataFrame:
    """(doc_id, component_id) of documents with an id: component_id is the smallest doc_id that links can reach."""
    return _classes(docs, width, block, 3, None)


def simhash_classes(docs: DataFrame, width: int = 5, block: int = 256, simhash_width: int = 3, radius: int = 3) -> DataFrame:
    """As ``near_classes``, with the links of near fingerprints among the links."""
    return _classes(docs, width, block, simhash_width, radius)


def _classes(docs: DataFrame, width: int, block: int, simhash_width: int, radius: int | None) -> DataFrame:
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter(F.col("doc_id").isNotNull())
    marked = materialize(_leading(docs, width, _ranks(docs, width), simhash_width), "leading")
    links = near_links(marked.drop("fp"), docs, width, block)
    if radius is not None:
        links = links.unionByName(simhash_links(marked, radius))
    parts = materialize(connected_components(links), "parts")
    classes = marked.groupBy("node").agg(F.min("doc_id").alias("rep"))
    named = materialize(classes.join(parts, "node", "left").select("node", "rep", F.coalesce("root", "node").alias("label")), "named")
    lowest = named.groupBy("label").agg(F.min("rep").alias("component_id"))
    ids = materialize(named.join(lowest, "label").select("node", "component_id"), "components")
    return marked.select("doc_id", "node").join(ids, "node").select("doc_id", "component_id")
