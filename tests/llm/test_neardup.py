"""The pipeline's near-duplicates against all pairs by brute force."""

import itertools
import random

import numpy as np
import pytest

import corpus_pipeline
from tufilter.llm import neardup, simhash


def slow_set(text):
    words = (text or "").lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def slow_kept(docs):
    sets = {d: slow_set(t) for d, t in docs}
    parent = {d: d for d in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sets, 2):
        if 9 * len(sets[a] & sets[b]) >= 4 * (len(sets[a]) + len(sets[b])):
            a, b = find(a), find(b)
            parent[max(a, b)] = min(a, b)
    return {find(d) for d in sets}


def corpus():
    rng = random.Random(3)
    words = lambda n: [f"w{rng.randrange(5000)}" for _ in range(n)]
    line = words(60)  # a line that many texts share
    texts = ["", None, "one", "One", "two words", *(" ".join(words(20) + line + words(20)) for _ in range(15))]
    for _ in range(12):
        base = words(rng.randint(8, 200))
        for edits in (0, 1, 1, 2, 3, 4):
            own = list(base)
            for _ in range(edits):
                own[rng.randrange(len(own))] = f"x{rng.randrange(10**6)}"
            texts.append(" ".join(own))
    base = words(150)
    for _ in range(40):  # one large group of near copies
        own = list(base)
        for _ in range(3):
            own[rng.randrange(150)] = f"y{rng.randrange(10**6)}"
        texts.append(" ".join(own))
    rng.shuffle(texts)
    return list(enumerate(texts))


@pytest.mark.parametrize("block", [256, 5])
def test_components_equal_brute_force(spark, block):
    docs = corpus()
    got = neardup.near_classes(spark.createDataFrame(docs, "doc_id bigint, text string"), block=block).collect()
    assert len(got) == len(docs)
    assert {r.component_id for r in got} == slow_kept(docs)


def test_stage_drops_copies_of_similarity_085(spark):
    base = [f"w{i}" for i in range(400)]
    near = [f"z{i}" if i % 60 == 30 else w for i, w in enumerate(base)]
    far = [f"z{i}" if i % 20 == 10 else w for i, w in enumerate(base)]
    docs = [(i, " ".join(t), "en", "s", 1) for i, t in enumerate((base, near, far))] + [(None, " ".join(base), "en", "s", 1)]
    frame = spark.createDataFrame(docs, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    kept = corpus_pipeline.simhash_near_dedup(spark, frame, "").collect()
    assert sorted(-1 if r.doc_id is None else r.doc_id for r in kept) == [-1, 0, 2]


def test_shared_counts_equal_loops():
    rng = random.Random(8)
    sets = [np.array(sorted(rng.sample(range(300), rng.randint(1, 120)))) for _ in range(50)]
    want = [[len(set(a) & set(b)) for b in sets] for a in sets]
    for dense in (1, 5, 100):
        got = neardup.shared_counts(sets, dense)
        off = ~np.eye(len(sets), dtype=bool)
        assert (got[off] == np.array(want)[off]).all()


def test_shingles_of_equal_words_only():
    shingles = neardup.Shingler(3)
    a, b, c, none = shingles(["a b c d", "A b  c d a b c", "a b c x", None])
    assert len(a) == 2 and len(b) == 4 and set(a) < set(b) and len(set(a) & set(c)) == 1 and len(none) == 0
    assert len(shingles(["one"])[0]) == 1 and shingles(["one two"])[0] != shingles(["two one"])[0]


def test_simhash_links_count_in_the_stage(spark):
    """A line repeated very often decides the fingerprint; the sets of such texts share less than 0.8."""
    often = " ".join(["again"] * 400)
    texts = [often + " " + " ".join(f"{c}{i}" for i in range(12)) for c in "ab"] + [" ".join(f"c{i}" for i in range(50))]
    fps = simhash.fingerprints(texts, 3).view(np.uint64)
    assert np.bitwise_count(fps[0] ^ fps[1]) <= 3 and len(slow_kept(list(enumerate(texts)))) == 3
    docs = [(i, t, "en", "s", 1) for i, t in enumerate(texts)]
    frame = spark.createDataFrame(docs, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    assert sorted(r.doc_id for r in corpus_pipeline.simhash_near_dedup(spark, frame, "").collect()) == [0, 2]
