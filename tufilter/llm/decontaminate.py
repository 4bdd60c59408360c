"""Benchmark decontamination with suffix arrays over the training text.

Every task holds shards of the training documents (slices of bounded size). It turns a shard's words into integers
(benchmark words have numbers, all others are one breaker), builds a suffix array over the shard, and binary-searches the
suffixes of all benchmark items in it, down to one window of words. Every place where a window stands marks the document
words inside it. Windows that follow one another in a document and in an item are one verbatim match; the longest of a
document is reported with its length and its places in the document and in the item. Documents with marked words are
contaminated and removed.

Only suffixes inside long enough runs of benchmark words can match, so only those are sorted, up to the end of their run
and at most ``window`` words deep; equal beginnings of test suffixes share one search. All of these cuts are exact. Word
numbers come from a 64-bit polynomial hash computed on whole byte buffers; every match is checked against the real words
before it counts, so a hash collision cannot produce a wrong result.

Scale: one narrow pass over the documents, no shuffle. The benchmark is broadcast in blocks of bounded size
(``block_chars``). A benchmark of several blocks makes a pass for each: the result of a pass is written, and its broadcast
and the table it read are dropped, before the next block is built, so driver and workers hold one block whatever the
benchmark's size.

Words: A-Z are lower-cased; a word is a run of 0-9, a-z or non-ASCII characters. Nulls and edge cases: a null or empty
text has no words and no hits; a null item or an item without words is never found; repeated items count by distinct
``item_id``; repeated documents give repeated rows; a null ``item_id`` is ignored; an empty benchmark marks nothing; an
empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tufilter.llm.common import checked_broadcast, map_arrow, remove_path, scratch_path, written

_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)

# byte classes: lower-cased byte value for word bytes, 0 for the rest
_WORD = np.zeros(256, dtype=np.uint8)
_WORD[0x30:0x3A] = np.arange(0x30, 0x3A)
_WORD[0x61:0x7B] = np.arange(0x61, 0x7B)
_WORD[0x41:0x5B] = np.arange(0x61, 0x7B)
_WORD[0x80:] = np.arange(0x80, 0x100)

_powers: dict[str, np.ndarray] = {}


def _power_table(n: int, base: int, name: str) -> np.ndarray:
    have = _powers.get(name)
    if have is None or len(have) < n:
        size = 1 << max(21, int(n - 1).bit_length())
        out = np.ones(size, dtype=np.uint64)
        with np.errstate(over="ignore"):
            filled = 1
            while filled < size:
                out[filled : 2 * filled] = out[:filled] * np.uint64(pow(base, filled, 1 << 64))
                filled *= 2
        _powers[name] = have = out
    return have


def word_spans(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Lower-cased bytes (0 at separators), word starts and word ends of a byte buffer."""
    low = _WORD[raw]
    inside = np.concatenate([[False], low != 0, [False]])
    edges = np.flatnonzero(inside[1:] != inside[:-1])
    return low, edges[0::2], edges[1::2]


def word_hashes(low: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit polynomial hash of every word, from one running sum over the buffer."""
    if len(starts) == 0:
        return np.zeros(0, dtype=np.uint64)
    with np.errstate(over="ignore"):
        n = len(low)
        total = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(low * _power_table(n, _BASE, "up")[:n], out=total[1:])
        return (total[ends] - total[starts]) * _power_table(n, _INVERSE, "down")[starts]


@dataclass
class BenchmarkBlock:
    """Items of one block as word numbers, with the vocabulary that gives words their numbers.

    ``windows`` holds each distinct beginning of a test suffix once: row w has ``sizes[w]`` word numbers, then zeros.
    ``owners[owner_at[w]:owner_at[w + 1]]`` are the items that contain it; ``place_item`` and ``place_at`` from
    ``places_at[w]`` to ``places_at[w + 1]`` are its items and its first words in them, repeats included.
    """

    item_ids: list[str | None]
    vocabulary: list[bytes]  # number n (from 1) is vocabulary[n - 1]
    hashes: np.ndarray  # sorted hashes of the vocabulary, and their numbers
    numbers: np.ndarray
    windows: np.ndarray
    sizes: np.ndarray
    owners: np.ndarray
    owner_at: np.ndarray
    place_item: np.ndarray
    place_at: np.ndarray
    places_at: np.ndarray

    @property
    def nbytes(self) -> int:
        return sum(map(len, self.vocabulary)) + self.hashes.nbytes + self.numbers.nbytes + self.windows.nbytes + self.owners.nbytes + self.place_item.nbytes + self.place_at.nbytes


def build_block(items: list[tuple[str | None, str | None]], window: int) -> BenchmarkBlock:
    numbers: dict[bytes, int] = {}
    ids: dict[str | None, int] = {}
    found: dict[tuple[int, ...], set[tuple[int, int]]] = {}
    for item_id, text in items:
        raw = np.frombuffer((text or "").encode("utf-8", "replace"), dtype=np.uint8)
        low, s, e = word_spans(raw)
        data = low.tobytes()
        row = [numbers.setdefault(data[a:b], len(numbers) + 1) for a, b in zip(s.tolist(), e.tolist())]
        if not row:
            continue
        item = ids.setdefault(item_id, len(ids))
        need = min(window, len(row))
        for i in range(len(row) - need + 1):
            found.setdefault(tuple(row[i : i + need]), set()).add((item, i))
    vocabulary = list(numbers)
    low, s, e = word_spans(np.frombuffer(b"\0".join(vocabulary) + b"\0", dtype=np.uint8))
    h = word_hashes(low, s, e)
    order = np.argsort(h)
    keys = list(found)
    windows = np.zeros((len(keys), window), dtype=np.int32)
    for w, key in enumerate(keys):
        windows[w, : len(key)] = key
    owners = [sorted({item for item, _ in found[k]}) for k in keys]
    places = [sorted(found[k]) for k in keys]
    return BenchmarkBlock(
        list(ids), vocabulary, h[order], (order + 1).astype(np.int32), windows, np.array([len(k) for k in keys], dtype=np.int32),
        np.array([o for own in owners for o in own], dtype=np.int64), np.cumsum([0, *map(len, owners)]),
        np.array([i for own in places for i, _ in own], dtype=np.int64), np.array([at for own in places for _, at in own], dtype=np.int64), np.cumsum([0, *map(len, places)]),
    )


class ShardSearch:
    """Suffix array over one shard of documents, searched by the suffixes of a benchmark block."""

    def __init__(self, block: BenchmarkBlock):
        self.block = block
        self.least = int(block.sizes.min(initial=1 << 30))
        self.deepest = int(block.sizes.max(initial=0))

    def number(self, hashes: np.ndarray) -> np.ndarray:
        b = self.block
        if not len(b.hashes):
            return np.zeros(len(hashes), dtype=np.int32)
        at = np.minimum(np.searchsorted(b.hashes, hashes), len(b.hashes) - 1)
        return np.where(b.hashes[at] == hashes, b.numbers[at], 0).astype(np.int32)

    def suffix_array(self, seq: np.ndarray) -> np.ndarray:
        """Start positions in runs of at least ``least`` benchmark words, in the order of the words up to the run's end."""
        n = len(seq)
        inside = np.concatenate([[False], seq != 0, [False]])
        edges = np.flatnonzero(inside[1:] != inside[:-1])
        begin, end = edges[0::2], edges[1::2]
        long = end - begin >= self.least
        begin, end = begin[long], end[long]
        sizes = end - begin
        if not len(begin):
            return np.zeros(0, dtype=np.int64)
        ends = np.repeat(end, sizes)
        first = np.cumsum(sizes) - sizes
        starts = np.arange(sizes.sum()) - np.repeat(first, sizes) + np.repeat(begin, sizes)
        _, rank = np.unique(seq[starts], return_inverse=True)
        index = np.arange(len(starts))
        width = 1
        while width < self.deepest:  # doubling: rank by ``width`` words, then by twice as many; past a run's end sorts first
            within = starts + width < ends
            second = np.where(within, rank[np.minimum(index + width, len(starts) - 1)] + 1, 0)
            _, rank = np.unique(rank.astype(np.int64) * (len(starts) + 2) + second, return_inverse=True)
            width *= 2
        return starts[np.argsort(rank, kind="stable")]

    def search(self, seq: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All (window, position) pairs where the window stands in the shard."""
        sa, b = self.suffix_array(seq), self.block
        none = np.zeros(0, dtype=np.int64)
        if not len(sa) or not len(b.sizes):
            return none, none
        padded = np.concatenate([seq, np.zeros(self.deepest + 1, dtype=seq.dtype)])
        live = np.arange(len(b.sizes))
        lo, hi = np.zeros(len(live), dtype=np.int64), np.full(len(live), len(sa), dtype=np.int64)
        done_w, done_lo, done_hi = [], [], []
        for depth in range(self.deepest):
            word = b.windows[live, depth]
            lo, hi = _bound(padded, sa, lo, hi, depth, word, False), _bound(padded, sa, lo, hi, depth, word, True)
            keep = hi > lo
            live, lo, hi = live[keep], lo[keep], hi[keep]
            whole = b.sizes[live] == depth + 1
            if whole.any():
                done_w.append(live[whole]), done_lo.append(lo[whole]), done_hi.append(hi[whole])
                live, lo, hi = live[~whole], lo[~whole], hi[~whole]
            if not len(live):
                break
        if not done_w:
            return none, none
        w, lo, hi = np.concatenate(done_w), np.concatenate(done_lo), np.concatenate(done_hi)
        count = hi - lo
        at = np.repeat(lo - (np.cumsum(count) - count), count) + np.arange(count.sum())
        return np.repeat(w, count), sa[at]


def _bound(padded, sa, lo, hi, depth, word, right: bool) -> np.ndarray:
    """Binary search of all queries at once in their intervals of the suffix array, on the word at ``depth``."""
    lo, hi = lo.copy(), hi.copy()
    while True:
        open_ = np.flatnonzero(lo < hi)
        if not len(open_):
            return lo
        mid = (lo[open_] + hi[open_]) >> 1
        seen = padded[sa[mid] + depth]
        below = seen <= word[open_] if right else seen < word[open_]
        lo[open_] = np.where(below, mid + 1, lo[open_])
        hi[open_] = np.where(below, hi[open_], mid)


def search_shard(texts: list[bytes], search: ShardSearch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words of each text; then, for every match, its text, first word within the text, and window."""
    raw = np.frombuffer(b"\0".join(texts) + b"\0", dtype=np.uint8)
    low, starts, ends = word_spans(raw)
    sizes = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts)) + 1
    doc_end = np.cumsum(sizes)
    doc = np.searchsorted(doc_end, starts, side="right")
    n_words = np.bincount(doc, minlength=len(texts))
    number = search.number(word_hashes(low, starts, ends))
    place = np.arange(len(starts)) + doc  # one break between texts
    seq = np.zeros(len(starts) + len(texts), dtype=np.int32)
    data, vocabulary = None, search.block.vocabulary
    while True:
        seq[place] = number
        window, at = search.search(seq)
        if not len(at):
            empty = np.zeros(0, dtype=np.int64)
            return n_words, empty, empty, window
        # check the real words of every match
        size = search.block.sizes[window].astype(np.int64)
        mark = np.zeros(len(seq) + 1, dtype=np.int64)
        np.add.at(mark, at, 1)
        np.add.at(mark, at + size, -1)
        word_at = np.full(len(seq), -1, dtype=np.int64)
        word_at[place] = np.arange(len(starts))
        hit = word_at[np.flatnonzero(np.cumsum(mark[:-1]) > 0)]
        data = data or low.tobytes()
        wrong = [i for i, s, e in zip(hit.tolist(), starts[hit].tolist(), ends[hit].tolist()) if data[s:e] != vocabulary[number[i] - 1]]
        if not wrong:
            break
        number[wrong] = 0  # two words share a hash: break the run there and search again
    first = word_at[at]
    text = doc[first]
    return n_words, text, first - (np.cumsum(n_words) - n_words)[text], window


def longest_matches(block: BenchmarkBlock, text: np.ndarray, start: np.ndarray, window: np.ndarray) -> dict[int, tuple[int, int, int, str | None]]:
    """The longest verbatim match of each text with a match: words, first word in the text, first word in the item, item.

    Places of windows on one diagonal of a text and an item that follow one another are one match. Of equally long ones
    the first in the text counts, then the first by item.
    """
    out: dict[int, tuple[int, int, int, str | None]] = {}
    count = np.diff(block.places_at)[window]
    for lo in range(0, len(window), 200_000):  # a bounded part of the matches at a time; cuts fall between texts
        hi = min(len(window), lo + 200_000)
        if lo and text[lo] == text[lo - 1]:
            lo = int(np.searchsorted(text, text[lo], side="right"))
        if hi < len(window):
            hi = int(np.searchsorted(text, text[hi - 1], side="right"))
        if lo >= hi:
            continue
        n = count[lo:hi]
        row = np.repeat(np.arange(lo, hi), n)
        at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(block.places_at[window[lo:hi]], n)
        t, p, item, q = text[row], start[row], block.place_item[at], block.place_at[at]
        size = block.sizes[window[row]].astype(np.int64)
        order = np.lexsort((p, p - q, item, t))
        t, p, item, q, size = t[order], p[order], item[order], q[order], size[order]
        joins = (t[1:] == t[:-1]) & (item[1:] == item[:-1]) & (p[1:] == p[:-1] + 1) & (q[1:] == q[:-1] + 1)
        first = np.flatnonzero(np.concatenate([[True], ~joins]))
        last = np.concatenate([first[1:], [len(t)]]) - 1
        words = p[last] - p[first] + size[last]
        for i in np.lexsort((item[first], p[first], -words, t[first])).tolist():
            f = first[i]
            out.setdefault(int(t[f]), (int(words[i]), int(p[f]), int(q[f]), block.item_ids[int(item[f])]))
    return out


_ADDED = ("hit_spans", "hit_items", "n_words", "n_hit", "longest")
_PASS = "hit_spans array<int>, hit_items array<string>, n_words bigint, n_hit bigint, longest struct<words: int, doc_word: int, item_word: int, item_id: string>"
_LONGEST = pa.struct([("words", pa.int32()), ("doc_word", pa.int32()), ("item_word", pa.int32()), ("item_id", pa.string())])


def _merge(spans: list[int]) -> list[int]:
    """Disjoint spans [start, end, start, end, ...] that cover the same words."""
    out: list[int] = []
    for a, z in sorted(zip(spans[0::2], spans[1::2])):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], z)
        else:
            out += [a, z]
    return out


def _one_pass(docs: DataFrame, shared, first: bool) -> DataFrame:
    """Add (or extend) the spans of hit words, the items found and the number of words of each document."""
    keep = [c for c in docs.columns if first or c not in _ADDED]
    schema = ", ".join([f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep] + [_PASS])

    def make():
        search = ShardSearch(shared.value)
        block = shared.value

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            names = batch.schema.names
            texts = [t or b"" for t in batch.column(names.index("text")).cast(pa.binary()).to_pylist()]
            n_words, text, start, window = search_shard(texts, search)
            spans: list[list[int]] = [[] for _ in texts] if first else [list(v) for v in batch.column(names.index("hit_spans")).to_pylist()]
            items: list[set] = [set() for _ in texts] if first else [set(v) for v in batch.column(names.index("hit_items")).to_pylist()]
            longest = [None] * len(texts) if first else batch.column(names.index("longest")).to_pylist()
            if len(text):
                by_text = np.argsort(text, kind="stable")
                for d, found in longest_matches(block, text[by_text], start[by_text], window[by_text]).items():
                    if longest[d] is None or found[0] > longest[d]["words"]:
                        longest[d] = dict(zip(("words", "doc_word", "item_word", "item_id"), found))
                size = block.sizes[window].astype(np.int64)
                order = np.lexsort((start, text))
                t, a, z = text[order], start[order], start[order] + size[order]
                base = np.concatenate([[0], np.cumsum(n_words + 1)])[t]  # one axis for all texts, with gaps
                a, z = a + base, z + base
                reach = np.maximum.accumulate(z)
                fresh = np.concatenate([[True], a[1:] > reach[:-1]])
                begin = np.flatnonzero(fresh)
                last = np.concatenate([begin[1:] - 1, [len(a) - 1]])
                for d, s, e, o in zip(t[begin].tolist(), a[begin].tolist(), reach[last].tolist(), base[begin].tolist()):
                    spans[d] += [s - o, e - o]
                pair = np.unique(text * len(block.sizes) + window)
                for d, w in zip((pair // len(block.sizes)).tolist(), (pair % len(block.sizes)).tolist()):
                    items[d].update(block.item_ids[o] for o in block.owners[block.owner_at[w] : block.owner_at[w + 1]])
            if not first:
                spans = [_merge(v) for v in spans]
            n_hit = [sum(v[1::2]) - sum(v[0::2]) for v in spans]
            columns = [batch.column(names.index(c)) for c in keep]
            return pa.RecordBatch.from_arrays(
                [*columns, pa.array(spans, pa.list_(pa.int32())), pa.array([sorted(i for i in v if i is not None) for v in items], pa.list_(pa.string())), pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array(longest, _LONGEST)],
                [*keep, *_ADDED],
            )

        return each

    return map_arrow(docs, make, schema, "text")


def _broadcast_block(spark: SparkSession, block: list[tuple[str | None, str]], window: int):
    built = build_block(block, window)
    return checked_broadcast(spark, built, built.nbytes, "a block of the benchmark")


def find_overlaps(docs: DataFrame, benchmark: DataFrame, window: int = 10, block_chars: int = 4_000_000) -> DataFrame:
    """``docs`` with ``hit_spans`` (start and end words of disjoint spans, flattened), ``hit_items`` (ids as
    text), ``n_words``, ``n_hit``, and ``longest``: the longest verbatim match (null without any).

    ``benchmark`` needs ``item_id`` and ``text``. It is read to the driver one block of about ``block_chars`` characters
    at a time; each block becomes one broadcast and one narrow pass, and all passes but the last are written out here.
    Columns of ``docs`` named like the results are replaced.
    """
    spark = docs.sparkSession
    out = docs.drop(*_ADDED)
    rows = benchmark.select(F.col("item_id").cast("string").alias("item_id"), "text").filter(F.length("text") > 0)
    first, block, chars, path = True, [], 0, None
    for row in rows.toLocalIterator():
        if chars >= block_chars:
            shared = _broadcast_block(spark, block, window)
            before, path = path, scratch_path(spark, "overlaps")
            out = written(_one_pass(out, shared, first), path)
            shared.destroy()
            if before:
                remove_path(spark, before)
            first, block, chars = False, [], 0
        block.append((row.item_id, row.text))
        chars += len(row.text)
    return _one_pass(out, _broadcast_block(spark, block, window), first)


def contamination_report(docs: DataFrame, benchmark: DataFrame, window: int = 10) -> DataFrame:
    """Per document: words, words hit, items found with their digest, and the verdict; other columns stay."""
    overlaps = find_overlaps(docs, benchmark, window)
    return (
        overlaps.withColumn("n_items", F.size("hit_items").cast("bigint"))
        .withColumn("items_sha256", F.sha2(F.concat_ws(",", F.array_sort("hit_items")), 256))
        .withColumn("contaminated", F.col("n_hit") > 0)
    )


def remove_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = 10) -> DataFrame:
    """Documents without any hit, with their own columns."""
    return find_overlaps(docs, benchmark, window).filter(F.size("hit_spans") == 0).select(*docs.columns)
