import itertools
import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tufilter.llm.components import connected_components
from tufilter.llm.simhash import covering_masks, drop_near_duplicates, fingerprints, forest, near_duplicates, near_links


def slow_fingerprint(text, width=3):
    raw = bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode())
    words, now = [], b""
    for c in raw + b" ":
        if c == 32 or 9 <= c <= 13:
            if now:
                words.append(now)
            now = b""
        else:
            now += bytes([c])
    if not words:
        return 0
    shingles = [b" ".join(words)] if len(words) < width else [b" ".join(words[i : i + width]) for i in range(len(words) - width + 1)]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << i for i in range(64) if 2 * sum(v >> i & 1 for v in h) > len(h))


def slow_components(pairs):
    """pairs: (doc_id, fp); returns {doc_id: smallest reachable}."""
    ids = [d for d, _ in pairs]
    parent = {d: d for d in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for (a, x), (b, y) in itertools.combinations(pairs, 2):
        if (x ^ y).bit_count() <= 3:
            a, b = find(a), find(b)
            parent[max(a, b)] = min(a, b)
    return {d: find(d) for d in ids}


def test_fingerprints_equal_the_definition():
    texts = [None, "", " \n\t", "One", "Two words", "Ünï CODE Words\x0bhere\x1cthere", "a b c d e f " * 50, "x y z w", "the cat sat on the mat"]
    want = [slow_fingerprint(t) for t in texts]
    got = [int(v) for v in fingerprints(texts, 3).view(np.uint64)]
    assert got == want


def test_masks_cover_every_set_of_three_positions():
    for fixed in (0, (1 << 34) - 1):
        masks = covering_masks(3, fixed)
        free = [i for i in range(64) if not fixed >> i & 1]
        assert len(masks) == 15
        for trio in itertools.combinations(free, 3):
            assert any(all(not m >> i & 1 for i in trio) for m in masks)
        assert all(m & fixed == fixed for m in masks)


def test_forest_connects_without_all_pairs():
    values = np.array([0, 1, 3, 7, 15, 255 << 20, 254 << 20], dtype=np.int64)
    links = forest(values, 1)
    assert len(links) == 5


@pytest.mark.parametrize("limit", [2, 8, 1024])
def test_links_and_components_equal_brute_force(spark, limit):
    rng = random.Random(5)
    fps = set()
    for _ in range(25):
        centre = rng.getrandbits(64)
        for _ in range(rng.randint(1, 14)):
            x = centre
            for _ in range(rng.randint(0, 4)):
                x ^= 1 << rng.randrange(64)
            fps.add(x)
    fps |= {0, 1, 3, 7, 15, 31}
    pairs = list(enumerate(sorted(fps)))
    signed = [(x - (1 << 64) if x >> 63 else x,) for _, x in pairs]
    links = near_links(spark.createDataFrame(signed, "fp bigint"), 3, limit)
    ids = {v[0]: i for (i, _), v in zip(pairs, signed)}
    rows = [(ids[r.a], ids[r.b]) for r in links.collect()]
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(rows, "a bigint, b bigint")).collect()}
    want = slow_components(pairs)
    assert {d: got.get(d, d) for d in want} == want


def test_near_duplicates_on_a_fixture(spark):
    base = " ".join(f"w{i}" for i in range(400))
    rows = [(5, base), (3, base + " x"), (9, base.upper()), (7, None), (8, ""), (None, ""), (20, "alone here now"), (20, "alone here now"), (21, base.replace("w399", "q"))]
    df = spark.createDataFrame([(i, t, "k") for i, t in rows], "doc_id bigint, text string, fp string")
    got = sorted((r.doc_id if r.doc_id is not None else -1, r.fp, r.component_id) for r in near_duplicates(df).collect())
    pairs = [(i, slow_fingerprint(t)) for i, t in dict(rows).items() if i is not None]
    want = slow_components(pairs)
    assert len(got) == len(rows)
    for d, fp, c in got:
        if d >= 0:
            assert c == want[d] and fp % (1 << 64) == dict(pairs)[d]
        else:
            assert c == 7
    kept = drop_near_duplicates(df)
    assert kept.columns == df.columns
    assert sorted(r.doc_id if r.doc_id is not None else -1 for r in kept.collect()) == sorted([-1, *set(want.values())])


def test_empty_tables(spark):
    df = spark.createDataFrame([], "doc_id bigint, text string")
    assert near_duplicates(df).count() == 0
    assert connected_components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_components_of_chains_and_hubs(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 60)] + [(200, 200)]
    df = spark.createDataFrame(edges, "a bigint, b bigint")
    got = {r.node: r.root for r in connected_components(df).collect()}
    assert got == {**{i: 0 for i in range(41)}, **{100 + i: 100 for i in range(60)}}
    assert connected_components(df).groupBy("node").count().filter(F.col("count") > 1).count() == 0


def test_dropping_keeps_columns_of_any_name(spark):
    docs = spark.createDataFrame([(1, "a b c d e f", "x", "p", 1), (2, "a b c d e f", "y", "q", 2), (3, "quite another text is here", "z", "r", 3)], "doc_id bigint, text string, kept_id string, component_id string, fp int")
    got = sorted(map(tuple, drop_near_duplicates(docs).collect()))
    assert got == [(1, "a b c d e f", "x", "p", 1), (3, "quite another text is here", "z", "r", 3)]


def test_fingerprints_hold_the_bits_of_few_hashes_at_once():
    import tracemalloc

    texts = [" ".join(f"w{(i * j) % 977}" for j in range(600)) for i in range(1, 301)] + [None, "", "one"]
    tracemalloc.start()
    try:
        together = fingerprints(texts, 3)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert together.tolist() == [int(fingerprints([t], 3)[0]) for t in texts]
    assert fingerprints([], 3).tolist() == []
    assert peak < 32 << 20
