"""BPE encoding and decoding with a minimal acyclic transducer lexicon.

The tokenizer file (path is a parameter) describes a word BPE: NFC, lower case, a split pattern, byte symbols and a mark
on the last symbol of a word. Encoding resolves each distinct word of a batch once: frequent words through a minimal
acyclic automaton that shares suffixes and whose path counts give the index of the word's ids; every other word by exact
merging, all words of the batch at once, one merge per word and round, always the lowest rank and leftmost place. Both
give the ids the file defines; the lexicon changes speed only.

The lexicon's words are counted over all documents (bounded memory per task: counts below a share of the text are
dropped on the way, as in lossy counting). The automaton travels as a checked broadcast; each Python worker writes its
transition table once to a file of its own, maps it read-only and unlinks it.

Nulls and edge cases: a null or empty text has no ids and decodes to the empty text; the literal strings of special
tokens in a text become their ids; symbols missing from the vocabulary are dropped, as the file says (no unknown token);
ids out of range or null decode to nothing; repeated rows repeat; an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import json
import os
import tempfile
import unicodedata
from collections import Counter
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tufilter.llm.common import checked_broadcast, give_back, map_arrow, slices, small_batches

NO_RANK = np.int32(1 << 30)


def byte_symbols() -> list[str]:
    """The printable symbol of each byte: printable Latin bytes stand for themselves, the rest follow from U+0100 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in plain]
    return [chr(b) if b in plain else chr(256 + rest.index(b)) for b in range(256)]


@dataclass
class WordBpe:
    """What a tokenizer file says, as arrays."""

    tokens: list[str]  # id -> token ("" for a gap)
    first_ids: np.ndarray  # byte -> id inside a word, -1 if the vocabulary has none
    last_ids: np.ndarray  # byte -> id at a word's end
    left: np.ndarray
    right: np.ndarray
    merged: np.ndarray  # merge number n joins left[n] and right[n] into merged[n]
    pattern: str
    special: dict[str, int]

    @property
    def nbytes(self) -> int:
        return sum(len(t) for t in self.tokens) * 2 + self.left.nbytes * 3


def load_word_bpe(path: str) -> WordBpe:
    """Read a tokenizer file; refuses settings that this operator does not implement."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    model, steps = spec["model"], spec["normalizer"]["normalizers"]
    split = spec["pre_tokenizer"]["pretokenizers"]
    kinds = [s["type"] for s in steps] + [s["type"] for s in split]
    if model["type"] != "BPE" or kinds != ["NFC", "Replace", "Lowercase", "Split", "ByteLevel"] or model["unk_token"] or spec["post_processor"] or spec["decoder"]:
        raise ValueError(f"{path} is not a word BPE of the known kind")
    if steps[1]["pattern"] != {"Regex": "\\s+"} or steps[1]["content"] != " " or not split[0]["invert"] or split[1]["use_regex"] or split[1]["add_prefix_space"]:
        raise ValueError(f"{path} splits words in an unknown way")
    vocab, end = model["vocab"], model["end_of_word_suffix"]
    special = {t["content"]: t["id"] for t in spec["added_tokens"]}
    tokens = [""] * (1 + max([*vocab.values(), *special.values()]))
    for t, i in {**vocab, **special}.items():
        tokens[i] = t
    pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
    known = [(vocab[a], vocab[b], vocab[a + b]) for a, b in pairs]
    left, right, merged = (np.array(v, dtype=np.int32) for v in zip(*known))
    symbols = byte_symbols()
    return WordBpe(
        tokens, np.array([vocab.get(s, -1) for s in symbols], dtype=np.int32), np.array([vocab.get(s + end, -1) for s in symbols], dtype=np.int32),
        left, right, merged, split[0]["pattern"]["Regex"], special,
    )


class Splitter:
    """Text to words: special strings, NFC, lower case, the file's pattern (white space never belongs to a word)."""

    def __init__(self, bpe: WordBpe):
        # spelled-out white space: the regex module counts U+001C to U+001F as space, the file's engine does not
        self.words = regex.compile(bpe.pattern.replace("\\s", "\\t-\\r \\x85\\p{Z}")).findall
        self.special = regex.compile("|".join(f"({regex.escape(s)})" for s in bpe.special)) if bpe.special else None
        self.marks = list(bpe.special)

    def plain(self, text: str) -> list[str]:
        if not text.isascii():
            if not unicodedata.is_normalized("NFC", text):
                text = unicodedata.normalize("NFC", text)
            text = text.replace("Σ", "σ")  # a capital sigma has one lower form here, whatever follows
        return self.words(text.lower())

    def __call__(self, text: str) -> list[str | int]:
        """Words; a special token is given as the number of its string (an int)."""
        if not any(m in text for m in self.marks):
            return self.plain(text)
        out: list[str | int] = []
        at = 0
        for m in self.special.finditer(text):
            out += self.plain(text[at : m.start()])
            out.append(self.marks.index(m.group()))
            at = m.end()
        return out + self.plain(text[at:])


def gather(flat: np.ndarray, begin: np.ndarray, count: np.ndarray) -> np.ndarray:
    """The stretches flat[begin:begin + count], one after another."""
    return flat[np.repeat(begin - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))]


def _lists(flat: np.ndarray, count: np.ndarray) -> list[list[int]]:
    values, ends = flat.tolist(), np.cumsum(count).tolist()
    return [values[a:z] for a, z in zip([0, *ends], ends)]


class Merger:
    """Exact merges for many words at once."""

    SLOTS = 1 << 19

    def __init__(self, bpe: WordBpe):
        self.bpe = bpe
        key = bpe.left.astype(np.uint64) << np.uint64(20) | bpe.right.astype(np.uint64)
        self.keys = np.full(self.SLOTS, -1, dtype=np.int64)
        self.rank = np.full(self.SLOTS, NO_RANK, dtype=np.int32)
        # open addressing, filled lowest merge number first: of equal pairs the first stays
        slot = self._slot(key)
        todo = np.arange(len(key))
        while len(todo):
            free = self.keys[slot[todo]] < 0
            want = slot[todo[free]]
            _, pick = np.unique(want, return_index=True)
            placed = todo[free][pick]
            self.keys[slot[placed]] = key[placed].astype(np.int64)
            self.rank[slot[placed]] = placed
            same = self.keys[slot[todo]] == key[todo].astype(np.int64)
            todo = todo[~same]
            slot[todo] = (slot[todo] + 1) % self.SLOTS

    def _slot(self, key: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return ((key * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - 19)).astype(np.int64)

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        shape = a.shape
        a, b = a.ravel().astype(np.int64), b.ravel().astype(np.int64)
        out = np.full(len(a), NO_RANK, dtype=np.int32)
        live = np.flatnonzero((a >= 0) & (b >= 0))
        key = a[live] << 20 | b[live]
        slot = self._slot(key.astype(np.uint64))
        while len(live):
            seen = self.keys[slot]
            hit = seen == key
            out[live[hit]] = self.rank[slot[hit]]
            go = ~hit & (seen >= 0)
            live, key, slot = live[go], key[go], (slot[go] + 1) % self.SLOTS
        return out.reshape(shape)

    def encode(self, words: list[bytes]) -> list[list[int]]:
        return _lists(*self.encode_flat(words))

    def encode_flat(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words (UTF-8), one after another, and how many each has; words of similar length are merged
        together, very long ones on their own."""
        sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
        parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # places of words, ids, number of ids
        low = 0
        for high in (4, 8, 12, 16, 24, 40, 64):
            chosen = np.flatnonzero((sizes > low) & (sizes <= high))
            low = high
            if len(chosen):
                parts.append((chosen, *self._together([words[i] for i in chosen.tolist()], sizes[chosen], high)))
        for i in np.flatnonzero(sizes > low).tolist():
            ids = self.encode_long(words[i])
            parts.append((np.array([i]), np.array(ids, dtype=np.int32), np.array([len(ids)])))
        count = np.zeros(len(words), dtype=np.int64)
        if not parts:
            return np.zeros(0, dtype=np.int32), count
        begin = np.zeros(len(words), dtype=np.int64)
        at = 0
        for chosen, ids, n in parts:
            count[chosen] = n
            begin[chosen] = at + np.cumsum(n) - n
            at += len(ids)
        return gather(np.concatenate([ids for _, ids, _ in parts]), begin, count), count

    def _together(self, words, sizes, width) -> tuple[np.ndarray, np.ndarray]:
        raw = np.frombuffer(b"".join([w.ljust(width, b"\0") for w in words]), dtype=np.uint8).reshape(len(words), width)
        column = np.arange(width)
        sym = np.where(column < sizes[:, None], self.bpe.first_ids[raw], -1).astype(np.int32)
        row = np.arange(len(words))
        sym[row, sizes - 1] = self.bpe.last_ids[raw[row, sizes - 1]]
        if (sym[column < sizes[:, None]] < 0).any():  # a byte without a symbol: drop it, word by word
            each = [self.encode_long(w) for w in words]
            return np.array([i for v in each for i in v], dtype=np.int32), np.array([len(v) for v in each])
        rank = np.full((len(words), width), NO_RANK, dtype=np.int32)
        rank[:, :-1] = self.ranks(sym[:, :-1], sym[:, 1:])
        where = np.arange(len(words))
        final = sym
        live = np.flatnonzero(rank.min(axis=1) < NO_RANK)
        sym, rank, where = sym[live], rank[live], where[live]
        while len(where):
            at = rank.argmin(axis=1)
            row = np.arange(len(where))
            joined = self.bpe.merged[rank[row, at]]
            # close the gap: everything right of the pair moves one place
            moves = column[1:-1] > at[:, None]
            sym[:, 1:-1] = np.where(moves, sym[:, 2:], sym[:, 1:-1])
            rank[:, 1:-1] = np.where(moves, rank[:, 2:], rank[:, 1:-1])
            sym[:, -1] = -1
            rank[:, -1] = NO_RANK
            sym[row, at] = joined
            after = np.minimum(at + 1, width - 1)
            rank[row, at] = self.ranks(joined, sym[row, after])
            inner = np.flatnonzero(at > 0)
            rank[inner, at[inner] - 1] = self.ranks(sym[inner, at[inner] - 1], joined[inner])
            done = rank.min(axis=1) >= NO_RANK
            if done.any():
                final[where[done]] = sym[done]
                sym, rank, where = sym[~done], rank[~done], where[~done]
        return final[final >= 0], (final >= 0).sum(axis=1)

    def encode_long(self, word: bytes) -> list[int]:
        """One word with a queue of merges: n log n, for words of any length."""
        sym = [int(v) for v in self.bpe.first_ids[np.frombuffer(word, dtype=np.uint8)]]
        sym[-1] = int(self.bpe.last_ids[word[-1]])
        sym = [s for s in sym if s >= 0]
        n = len(sym)
        if n < 2:
            return sym
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        start = self.ranks(np.array(sym[:-1]), np.array(sym[1:]))
        queue = [(int(r), i, sym[i], sym[i + 1]) for i, r in enumerate(start) if r < NO_RANK]
        heapq.heapify(queue)

        def push(i: int, j: int) -> None:
            r = int(self.ranks(np.array([sym[i]]), np.array([sym[j]]))[0])
            if r < NO_RANK:
                heapq.heappush(queue, (r, i, sym[i], sym[j]))

        while queue:
            r, i, a, b = heapq.heappop(queue)
            j = after[i]
            if sym[i] != a or j >= n or sym[j] != b:
                continue
            sym[i], sym[j] = int(self.bpe.merged[r]), -1
            after[i] = after[j]
            if after[j] < n:
                before[after[j]] = i
                push(i, after[j])
            if before[i] >= 0:
                push(before[i], i)
        return [s for s in sym if s >= 0]


# --- the lexicon -----------------------------------------------------------------------------------------------------


@dataclass
class Transducer:
    """Minimal acyclic automaton over word bytes; the index of a word is the number of words before it.

    ``state``, ``byte``, ``target`` list the transitions; ``skip`` is the number of words that go through smaller bytes
    of the same state. ``ids[offsets[i]:offsets[i + 1]]`` are the output ids of word i.
    """

    state: np.ndarray
    byte: np.ndarray
    target: np.ndarray
    skip: np.ndarray
    final: np.ndarray
    ids: np.ndarray
    offsets: np.ndarray

    @property
    def nbytes(self) -> int:
        return sum(a.nbytes for a in (self.state, self.byte, self.target, self.skip, self.final, self.ids, self.offsets))


def build_transducer(entries: dict[bytes, list[int]]) -> Transducer:
    """Words are added in byte order; states behind the common prefix are final and merge with equal ones."""
    words = sorted(w for w in entries if w)
    children: list[dict[int, int]] = [{}]
    final: list[bool] = [False]
    registry: dict[tuple, int] = {}
    path: list[tuple[int, int, int]] = []  # (parent, byte, child) of the last word

    def settle(down_to: int) -> None:
        while len(path) > down_to:
            parent, byte, child = path.pop()
            shape = (final[child], tuple(children[child].items()))
            children[parent][byte] = registry.setdefault(shape, child)

    last = b""
    for w in words:
        common = len(os.path.commonprefix([w, last]))
        settle(common)
        node = path[-1][2] if path else 0
        for byte in w[common:]:
            children.append({})
            final.append(False)
            child = len(children) - 1
            children[node][byte] = child
            path.append((node, byte, child))
            node = child
        final[node] = True
        last = w
    settle(0)
    # number the states that are left, the start first, and count the words behind each
    order, number, stack = [], {}, [0]
    while stack:
        s = stack.pop()
        if s not in number:
            number[s] = len(order)
            order.append(s)
            stack += children[s].values()
    count: dict[int, int] = {}

    todo = [0]
    while todo:
        s = todo[-1]
        missing = [c for c in children[s].values() if c not in count]
        if missing:
            todo += missing
        else:
            count[s] = final[s] + sum(count[c] for c in children[s].values())
            todo.pop()
    state, byte, target, skip = [], [], [], []
    for s in order:
        before = int(final[s])
        for b, c in sorted(children[s].items()):
            state.append(number[s]), byte.append(b), target.append(number[c]), skip.append(before)
            before += count[c]
    as_int = lambda v: np.array(v, dtype=np.int32)
    return Transducer(
        as_int(state), np.array(byte, dtype=np.uint8), as_int(target), as_int(skip), np.array([final[s] for s in order]),
        as_int([i for w in words for i in entries[w]]), as_int(np.cumsum([0, *(len(entries[w]) for w in words)])),
    )


class MappedLexicon:
    """Transducer in a memory-mapped table; looks up many words at once."""

    def __init__(self, fst: Transducer):
        self.fst = fst
        self.kind = np.zeros(256, dtype=np.int64)  # 0: a byte that no word has
        used = np.unique(fst.byte)
        self.kind[used] = np.arange(1, len(used) + 1)
        self.kinds = len(used) + 1
        shape = (len(fst.final) * self.kinds, 2)
        handle, name = tempfile.mkstemp(prefix="lexicon-")
        try:
            os.ftruncate(handle, max(1, shape[0]) * 8)
            table = np.memmap(name, dtype=np.int32, mode="r+", shape=shape)
            table[:] = -1
            at = fst.state.astype(np.int64) * self.kinds + self.kind[fst.byte]
            table[at, 0] = fst.target
            table[at, 1] = fst.skip
            table.flush()
            self.table = np.memmap(name, dtype=np.int32, mode="r", shape=shape)
        finally:
            os.close(handle)
            os.unlink(name)

    def find(self, words: list[bytes]) -> np.ndarray:
        """Index of each word, -1 if the lexicon lacks it."""
        sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
        flat = self.kind[np.frombuffer(b"".join(words), dtype=np.uint8)] if len(words) else np.zeros(0, dtype=np.int64)
        begin = np.cumsum(sizes) - sizes
        state, index = np.zeros(len(words), dtype=np.int64), np.zeros(len(words), dtype=np.int64)
        live = np.flatnonzero(sizes > 0)
        out = np.full(len(words), -1, dtype=np.int64)
        depth = 0
        while len(live):
            step = self.table[state[live] * self.kinds + flat[begin[live] + depth]]
            ok = step[:, 0] >= 0
            live = live[ok]
            state[live] = step[ok, 0]
            index[live] += step[ok, 1]
            depth += 1
            ended = live[sizes[live] == depth]
            ended = ended[self.fst.final[state[ended]]]
            out[ended] = index[ended]
            live = live[sizes[live] > depth]
        return out

    def ids(self, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        begin = self.fst.offsets[index].astype(np.int64)
        count = self.fst.offsets[index + 1] - begin
        return gather(self.fst.ids, begin, count), count


@dataclass
class Encoder:
    """Words of a task are resolved once, numbered, and kept while they are few enough."""

    bpe: WordBpe
    fst: Transducer
    keep_words: int = 250_000

    def __post_init__(self):
        self.split, self.merger, self.lexicon = Splitter(self.bpe), Merger(self.bpe), MappedLexicon(self.fst)
        self.forget()

    def forget(self) -> None:
        special = list(self.bpe.special.values())
        self.number: dict[str | int, int] = {n: n for n in range(len(special))}  # word -> its place below
        self.flat = np.array(special, dtype=np.int32)
        self.count = np.ones(len(special), dtype=np.int64)

    def learn(self, words: list[str]) -> None:
        raw = [w.encode("utf-8", "replace") for w in words]
        index = self.lexicon.find(raw)
        known, rest = np.flatnonzero(index >= 0), np.flatnonzero(index < 0)
        flat_known, count_known = self.lexicon.ids(index[known])
        flat_rest, count_rest = self.merger.encode_flat([raw[i] for i in rest.tolist()])
        first = len(self.count)
        for n, i in enumerate([*known.tolist(), *rest.tolist()]):
            self.number[words[i]] = first + n
        self.flat = np.concatenate([self.flat, flat_known, flat_rest])
        self.count = np.concatenate([self.count, count_known, count_rest])

    def encode_flat(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, one after another, and how many each text has."""
        per_text = [self.split(t) if t else [] for t in texts]
        if len(self.number) > self.keep_words:
            self.forget()
        fresh = set().union(*per_text).difference(self.number)
        if fresh:
            self.learn(list(fresh))
        sizes = np.fromiter(map(len, per_text), dtype=np.int64, count=len(texts))
        words = np.fromiter(map(self.number.__getitem__, chain.from_iterable(per_text)), dtype=np.int64, count=int(sizes.sum()))
        begin = np.cumsum(self.count) - self.count
        count = self.count[words]
        total = np.concatenate([[0], np.cumsum(count)])
        ends = np.cumsum(sizes)
        return gather(self.flat, begin[words], count), total[ends] - total[ends - sizes]

    def encode(self, texts: list[str | None]) -> list[list[int]]:
        return _lists(*self.encode_flat(texts))


class WordCounts:
    """Counts of a task's words. A word is remembered from its second time on; of the first a place in a bit table is kept
    (two words that share one are counted once too often). Most words of a text come once, so few are remembered."""

    SEEN, MOST = 1 << 22, 250_000

    def __init__(self, share: float):
        self.share, self.often, self.total, self.seen = share, {}, 0, bytearray(self.SEEN)

    def add(self, words: list[str]) -> None:
        often, seen = self.often, self.seen
        for w, n in Counter(words).items():
            if w in often:
                often[w] += n
                continue
            place = xxhash.xxh32_intdigest(w.encode("utf-8", "replace")) & (self.SEEN - 1)
            if seen[place] or n > 1:
                often[w] = n + seen[place]
            seen[place] = 1
        self.total += len(words)
        if len(often) > self.MOST:
            floor = max(1, int(self.total * self.share / 4))
            self.often = {w: n for w, n in often.items() if n > floor}

    def reaching(self) -> list[tuple[str, int]]:
        """Words with at least half the share of the words so far, and two at least."""
        return [(w, n) for w, n in self.often.items() if n >= max(2, self.total * self.share / 2)]


def frequent_words(docs: DataFrame, bpe: WordBpe, share: float = 4e-6, limit: int = 30_000) -> list[str]:
    """Words with about ``share`` of all words of all documents, at most ``limit``, most frequent first (ties by word).

    Each task counts its words in bounded memory and passes on those that reach half the share of its own text; a word
    with the share overall reaches that in some task, and the sums of what is passed on rank the words.
    """
    shared = checked_broadcast(docs.sparkSession, bpe, bpe.nbytes, "the tokenizer")

    def run(batches):
        split, counted = Splitter(shared.value), WordCounts(share)
        for batch in batches:
            for part in slices(batch, "text"):
                counted.add([w for t in part.column(0).to_pylist() if t for w in split.plain(t)])
        kept = counted.reaching()
        counted.often.clear()
        give_back()
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in kept], pa.string()), pa.array([n for _, n in kept], pa.int64())], ["word", "n"])

    small_batches(docs.sparkSession)
    counted = docs.select("text").mapInArrow(run, "word string, n bigint").groupBy("word").agg(F.sum("n").alias("n"))
    return [r.word for r in counted.orderBy(F.desc("n"), "word").limit(limit).collect()]


def build_lexicon(bpe: WordBpe, words: list[str]) -> Transducer:
    raw = sorted({w.encode("utf-8", "replace") for w in words if w})
    return build_transducer(dict(zip(raw, Merger(bpe).encode(raw))))


def _schema(df: DataFrame, added: str) -> str:
    return ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema] + [added])


def encode(docs: DataFrame, bpe: WordBpe, lexicon: Transducer, column: str = "ids") -> DataFrame:
    """``docs`` with an array of token ids for each whole text (a column of that name is replaced)."""
    spark = docs.sparkSession
    docs = docs.drop(column)
    shared = checked_broadcast(spark, (bpe, lexicon), bpe.nbytes + lexicon.nbytes, "the tokenizer with its lexicon")

    def make():
        encoder = Encoder(*shared.value)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            flat, count = encoder.encode_flat(batch.column(batch.schema.names.index("text")).to_pylist())
            ends = np.concatenate([[0], np.cumsum(count)]).astype(np.int32)
            return pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(pa.array(ends), pa.array(flat.astype(np.int32)))], [*batch.schema.names, column])

        return each

    return map_arrow(docs, make, _schema(docs, f"`{column}` array<int>"), "text")


def count_tokens(docs: DataFrame, bpe: WordBpe, lexicon: Transducer, column: str = "n_tokens") -> DataFrame:
    """``docs`` with the number of token ids of each whole text in place of the text; ids stay in the Python workers."""
    docs = docs.drop(column)
    shared = checked_broadcast(docs.sparkSession, (bpe, lexicon), bpe.nbytes + lexicon.nbytes, "the tokenizer with its lexicon")
    rest = [c for c in docs.columns if c != "text"]

    def make():
        encoder = Encoder(*shared.value)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            names = batch.schema.names
            _, count = encoder.encode_flat(batch.column(names.index("text")).to_pylist())
            return pa.RecordBatch.from_arrays([*[batch.column(names.index(c)) for c in rest], pa.array(count.astype(np.int64))], [*rest, column])

        return each

    return map_arrow(docs, make, _schema(docs.select(*rest), f"`{column}` bigint"), "text")


def _decoded(ids: pa.ListArray, tokens: list[str]) -> pa.Array:
    texts, gaps = [], "" in tokens
    for v in ids:
        known = np.asarray(v.values.drop_null(), dtype=np.int64) if v.is_valid else np.zeros(0, dtype=np.int64)
        known = known[(known >= 0) & (known < len(tokens))].tolist()
        words = map(tokens.__getitem__, known)
        texts.append(" ".join([t for t in words if t] if gaps else words))
    return pa.array(texts, pa.string())


def encode_decode(docs: DataFrame, bpe: WordBpe, lexicon: Transducer, ids: str = "ids", column: str = "decoded") -> DataFrame:
    """``decode`` of ``encode`` without the text, in one Python worker: two chained ones hold the tokenizer twice."""
    docs = docs.drop(ids, column)
    shared = checked_broadcast(docs.sparkSession, (bpe, lexicon), bpe.nbytes + lexicon.nbytes, "the tokenizer with its lexicon")
    rest = [c for c in docs.columns if c != "text"]

    def make():
        encoder, tokens = Encoder(*shared.value), shared.value[0].tokens

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            at = batch.schema.names.index
            flat, count = encoder.encode_flat(batch.column(at("text")).to_pylist())
            ends = np.concatenate([[0], np.cumsum(count)]).astype(np.int32)
            found = pa.ListArray.from_arrays(pa.array(ends), pa.array(flat.astype(np.int32)))
            return pa.RecordBatch.from_arrays([*[batch.column(at(c)) for c in rest], found, _decoded(found, tokens)], [*rest, ids, column])

        return each

    return map_arrow(docs, make, _schema(docs.select(*rest), f"`{ids}` array<int>, `{column}` string"), "text")


def decode(df: DataFrame, bpe: WordBpe, ids: str = "ids", column: str = "decoded") -> DataFrame:
    """``df`` with the text of an array of ids: the tokens joined by one space, special tokens included."""
    spark = df.sparkSession
    df = df.drop(column)
    shared = checked_broadcast(spark, bpe, bpe.nbytes, "the tokenizer")

    def run(batches):
        tokens = shared.value.tokens
        for batch in batches:
            for start in range(0, len(batch), 256):
                part = batch.slice(start, 256)
                yield pa.RecordBatch.from_arrays([*part.columns, _decoded(part.column(part.schema.names.index(ids)), tokens)], [*part.schema.names, column])
        give_back()

    small_batches(spark)
    return df.mapInArrow(run, _schema(df, f"`{column}` string"))
