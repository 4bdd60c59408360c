"""Language models, classifier, selection, diversity and streams against plain versions."""

import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from tufilter.operators import classify, diversity, lm, packedlm, rules
from tufilter.operators import select as selection
from tufilter.sources import fixtures
from tufilter.streaming import units as streams

LINES = ["a b c a b", "a b d", "c a", "b", "a b c", "d d a b c"]


@pytest.fixture(scope="module")
def sentences(spark):
    return spark.createDataFrame(list(enumerate(LINES)), "id bigint, text string")


def plain_kn(order, discounts):
    """Interpolated Kneser-Ney by dictionaries; discounts(n-gram counts) gives a function of a count."""
    top = Counter()
    for line in LINES:
        t = [lm.START] * max(order - 1, 1) + line.split() + [lm.END]
        for i in range(max(order - 1, 1), len(t)):
            top[tuple(t[i - order + 1 : i + 1])] += 1
    tables = [top]
    while len(next(iter(tables[0]))) > 1:
        tables.insert(0, Counter(g[1:] for g in tables[0]))
    floor = 1 / (len(tables[0]) + 1)
    cuts = [discounts(t) for t in tables]

    def prob(ctx, word):
        if len(ctx) == 0:
            t = tables[0]
            total, mass = sum(t.values()), sum(min(cuts[0](n), n) for n in t.values())
            n = t.get((word,), 0)
            return (max(n - cuts[0](n), 0) if n else 0) / total + mass / total * floor
        t, cut = tables[len(ctx)], cuts[len(ctx)]
        inside = {g: n for g, n in t.items() if g[:-1] == ctx}
        if not inside:
            return prob(ctx[1:], word)
        total, mass = sum(inside.values()), sum(min(cut(n), n) for n in inside.values())
        n = inside.get((*ctx, word), 0)
        return (max(n - cut(n), 0) if n else 0) / total + mass / total * prob(ctx[1:], word)

    return prob, [g[0] for g in tables[0]]


@pytest.mark.parametrize("order", [1, 2, 3])
def test_kneser_ney_equals_the_plain_version_and_sums_to_one(spark, sentences, order):
    model = lm.train_kn(lm.ngram_counts(sentences, order), order)
    prob, vocabulary = plain_kn(order, lambda t: lambda n: 0.75)
    held = spark.createDataFrame([(i, x) for i, x in enumerate(["a b c", "d z a", "", "z z", "c a b d"])], "id bigint, text string")
    for r in lm.token_probabilities(held, ["id"], model).collect():
        ctx = tuple(r.ctx.split(lm.SEP)) if order > 1 else ()
        assert r.p == pytest.approx(prob(ctx, r.word)), (ctx, r.word)
    contexts = {("a", "b"), ("q", "q"), ("b", "c")}
    for ctx in contexts:
        ctx = ctx[2 - (order - 1) :] if order > 1 else ()
        assert sum(prob(ctx, w) for w in [*vocabulary, "<unk>"]) == pytest.approx(1.0)


def test_modified_discounts(spark, sentences):
    table = lm.ngram_counts(sentences, 2)
    n = Counter(r.n for r in table.collect())
    y = n[1] / (n[1] + 2 * n[2])
    want = [1 - 2 * y * n[2] / n[1], 2 - 3 * y * n[3] / n[2], 3 - 4 * y * (n[4] / n[3] if n[3] else 0)]
    assert lm._discounts(table) == [pytest.approx(min(max(v, 0), k)) for v, k in zip(want, (1, 2, 3))]
    model = lm.train_kn(table, 2, modified=True)
    assert 0 < lm.token_probabilities(sentences, ["id"], model).agg(F.min("p")).first()[0] < 1


HELD = ["a b c", "d z a", "", "z z", "c a b d", "a b c a b", None]


@pytest.mark.parametrize("part, modified, unknown", [(packedlm.PART, True, "exclude"), (5, False, "include"), (5, True, "include")])
def test_packed_trigrams_give_the_perplexities_of_the_joined_ones(spark, sentences, monkeypatch, part, modified, unknown):
    monkeypatch.setattr(packedlm, "PART", part)
    joined, packed = lm.train_kn(lm.ngram_counts(sentences, 3), 3, modified=modified), packedlm.train(sentences, modified)
    assert isinstance(packed, packedlm.PackedModel) and packed.n_parts == (1 if part > 100 else 4)
    held = spark.createDataFrame(list(enumerate(HELD)) + [(0, "b a")], "id bigint, text string").repartition(3, "id")
    for end in (True, False):
        want = {r.id: r.ppl for r in lm.perplexity(held, ["id"], joined, end=end, unknown=unknown).collect()}
        got = {r.id: r.ppl_text for r in packedlm.perplexities(held, ["id"], {"text": packed}, end, unknown).collect()}
        assert {k: v for k, v in got.items() if v is not None} == pytest.approx(want) and set(got) == set(range(len(HELD)))


def test_packed_trigrams_move_few_bytes(spark):
    """2,000 sentences of 40 words: at most 16 bytes are shuffled for a token and its answer."""
    rng = random.Random(5)
    text = spark.createDataFrame([(i, " ".join(rng.choice("abcdefghij") + rng.choice("klmnop") for _ in range(40))) for i in range(2000)], "id bigint, text string").repartition(2)
    found = packedlm.perplexities(text, ["id"], {"text": packedlm.train(text)})
    written = lambda: spark._jsc.sc().statusStore().executorList(True).apply(0).totalShuffleWrite()
    before = written()
    assert found.count() == 2000
    assert written() - before < 2000 * 41 * 16  # bytes


def test_a_model_that_cannot_be_packed_is_joined(spark, sentences, monkeypatch):
    joined = lm.train_kn(lm.ngram_counts(sentences, 3), 3)
    want = {r.id: r.ppl for r in lm.perplexity(sentences, ["id"], joined).collect()}
    for limit in ("MOST_WORDS", "MOST_MIDDLE"):
        with monkeypatch.context() as m:
            m.setattr(packedlm, limit, 3)
            other = packedlm.train(sentences)
        assert isinstance(other, lm.NgramModel)
        assert {r.id: r.ppl_text for r in packedlm.perplexities(sentences, ["id"], {"text": other}).collect()} == pytest.approx(want)


def test_packed_trigrams_of_no_sentence(spark, sentences):
    empty = packedlm.train(sentences.filter("id < 0"))
    joined = lm.train_kn(lm.ngram_counts(sentences.filter("id < 0"), 3), 3)
    want = {r.id: r.ppl for r in lm.perplexity(sentences, ["id"], joined).collect()}
    assert {r.id: r.ppl_text for r in packedlm.perplexities(sentences, ["id"], {"text": empty}).collect()} == pytest.approx(want)


def test_perplexity_of_a_uniform_unigram_is_the_vocabulary_size(spark):
    text = spark.createDataFrame([(1, "a b c d")], "id bigint, text string")
    model = lm.train_addk(lm.ngram_counts(text, 1), 1, k=1e-12)
    got = lm.perplexity(text, ["id"], model).first()
    assert got.n_tokens == 5 and got.ppl == pytest.approx(5.0)


def test_backoff_scores(spark, sentences):
    model = lm.train_backoff(lm.ngram_counts(sentences, 2), 2)
    got = {(r.ctx, r.word): r.p for r in lm.token_probabilities(spark.createDataFrame([(1, "a d")], "id bigint, text string"), ["id"], model).collect()}
    total = Counter(w for x in LINES for w in [*x.split(), lm.END])
    assert got[("a", "d")] == pytest.approx(0.4 * total["d"] / sum(total.values()))


def test_classifier_equals_newton_and_gradient_vanishes(spark):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(400, 3))
    y = (x @ [1.5, -2.0, 0.0] + rng.normal(size=400) > 0.3).astype(int)
    df = spark.createDataFrame([(*map(float, r), int(t)) for r, t in zip(x, y)], "a double, b double, c double, auto_label int")
    model = classify.train_classifier(df, ["a", "b", "c"])
    z = np.column_stack([x, np.ones(400)])
    w, ridge = np.zeros(4), np.diag([1 / 400] * 3 + [0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-z @ w))
        w -= np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z / 400 + ridge, z.T @ (p - y) / 400 + ridge @ w)
    assert [*model.weights, model.intercept] == pytest.approx(w.tolist(), abs=1e-4)
    gradient = {r.part: r.value for r in classify.lr_gradient(df, model, "auto_label", reg=1 / 400).collect()}
    assert all(abs(v) < 1e-5 for k, v in gradient.items() if k != "loss")
    assert classify.constant_features(df.withColumn("k", F.lit(1.0)), ["a", "k"]) == ["k"]
    with pytest.raises(ValueError):
        classify.train_classifier(df.filter("auto_label = 1"), ["a"])


def test_model_round_trip(spark, tmp_path):
    model = classify.LinearModel(("a", "b"), (0.5, -1.25), 0.125)
    classify.save_model(model, spark, str(tmp_path / "m"))
    again = classify.load_model(spark, str(tmp_path / "m"))
    assert (list(again.names), list(again.weights), again.intercept) == (["a", "b"], [0.5, -1.25], 0.125)


@pytest.mark.parametrize("small", [3, 50_000])
def test_selection_equals_a_global_order(spark, monkeypatch, small):
    monkeypatch.setattr(selection, "SMALL", small)
    rng = random.Random(9)
    rows = [(i, rng.choice([rng.random(), 0.5, 0.25]), rng.randint(1, 30)) for i in range(400)] + [(1000, -100.0, 5), (1001, None, 5)]
    df = spark.createDataFrame(rows, "tu_id bigint, score double, words bigint")
    order = sorted((r for r in rows if r[1] is not None and r[1] > -100), key=lambda r: (-r[1], r[0]))
    for budget in (0, 17, 500, 2500, 10**6):
        for policy in ("not_exceed", "cross"):
            total, want = 0, set()
            for r in order:
                if (total + r[2] > budget) if policy == "not_exceed" else (total >= budget):
                    break
                total += r[2]
                want.add(r[0])
            got = [r.tu_id for r in selection.select_by_budget(df, budget, policy=policy).collect()]
            assert len(got) == len(set(got)) and set(got) == want, (budget, policy)
    both = selection.select_budgets(df, [300, 2500]).filter("selected_300 = 1 and selected_2500 = 0")
    assert both.count() == 0


def greedy(scores, pairs):
    near = defaultdict(set)
    for a, b in pairs:
        near[a].add(b), near[b].add(a)
    kept = set()
    for i in sorted(scores, key=lambda i: (-scores[i], i)):
        if not near[i] & kept:
            kept.add(i)
    return kept


def test_diversity_equals_the_sequential_walk(spark):
    rng = np.random.default_rng(2)
    x = rng.normal(size=(150, 8))
    vectors = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "tu_id bigint, vec array<double>")
    unit = x / np.linalg.norm(x, axis=1)[:, None]
    want = {(i, j) for i in range(150) for j in range(i + 1, 150) if unit[i] @ unit[j] > 0.6}
    exact = diversity.close_pairs_exact(vectors, 0.6, "tu_id", "vec")
    assert {(r.a, r.b) for r in exact.collect()} == want
    scores = {i: float((i * 7919) % 100) for i in range(150)}
    scored = spark.createDataFrame(list(scores.items()), "tu_id bigint, score double")
    kept = greedy(scores, want)
    assert {r.tu_id for r in diversity.diversify(scored, vectors, 0.6, method="exact").collect()} == kept
    for block in (512, 7):  # in the second case every bucket is cut into blocks
        lsh = {(r.a, r.b) for r in diversity.close_pairs_lsh(vectors, 0.6, "tu_id", "vec", bits=3, block=block).collect()}
        assert lsh <= want and len(lsh) >= 0.95 * len(want)


@pytest.mark.parametrize("range_rows", [100_000, 13])
def test_window_diversity_equals_a_loop(spark, range_rows):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(120, 4))
    scores = [round(float(s), 1) for s in rng.uniform(size=120)]  # many ties
    vectors = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "tu_id bigint, vec array<double>")
    scored = spark.createDataFrame(list(enumerate(scores)), "tu_id bigint, score double")
    unit = x / np.linalg.norm(x, axis=1)[:, None]
    order = sorted(range(120), key=lambda i: (-scores[i], i))
    want = {i for at, i in enumerate(order) if all(unit[i] @ unit[j] <= 0.5 for j in order[max(0, at - 5) : at])}
    got = [r.tu_id for r in diversity.diversify(scored, vectors, 0.5, method="window", window=5, range_rows=range_rows).collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_odd_vectors_take_no_part(spark):
    rows = [(1, [1.0, 0.0]), (2, [1.0, 0.1]), (3, [1.0]), (4, None), (5, [float("nan"), 1.0]), (6, [0.0, 0.0]), (7, [1.0, None]), (8, [float("inf"), 1.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    for find in (diversity.close_pairs_exact, diversity.close_pairs_lsh):
        assert [(r.a, r.b) for r in find(df, 0.9).collect()] == [(1, 2)]
        assert find(df.limit(0), 0.9).collect() == []


def test_segment_vectors_count_hashed_words(spark):
    import hashlib
    import re

    texts = [(1, "A b a"), (2, ""), (3, None), (4, "Äö x9x")]
    got = {r.tu_id: r.vec for r in diversity.segment_vector(spark.createDataFrame(texts, "tu_id bigint, t string"), "tu_id", "t", size=16).collect()}
    for i, t in texts:
        want = [0.0] * 16
        for w in re.findall(r"[^\W\d_]+", (t or "").lower()):
            want[int(hashlib.md5(w.encode()).hexdigest()[:8], 16) % 16] += 1
        assert got[i] == want


def test_diverse_pool_equals_the_sequential_walk(spark):
    from tufilter.plans.pipeline import diverse, unit_vectors
    from tufilter.plans.workloads import passed_mix

    units = passed_mix(spark, "/root/testdata/sf0.001").select("tu_id", "src", "tgt", "align_score").withColumnRenamed("align_score", "rank_score")
    vec = {r.tu_id: np.array(r.vec) for r in unit_vectors(units).collect()}
    rows = sorted(units.collect(), key=lambda r: (-r.rank_score, r.tu_id))
    kept, sides = [], set()
    fold = lambda t: " ".join(t.lower().split())
    for r in rows:
        if (fold(r.src), fold(r.tgt)) in sides:
            continue
        sides.add((fold(r.src), fold(r.tgt)))
        v = vec[r.tu_id]
        if all(v @ vec[k] / np.sqrt((v @ v) * (vec[k] @ vec[k])) <= 0.9 for k in kept):
            kept.append(r.tu_id)
    assert {r.tu_id for r in diverse(units, 0.9).collect()} == set(kept)


def test_odd_scores_are_never_selected(spark):
    rows = [(1, float("nan"), 5), (2, 0.5, 5), (3, float("inf"), 5), (4, None, 5), (5, -100.0, 5), (6, 0.4, 5), (2**60 + 1, 0.3, 5), (2**60 + 2, 0.3, 5)]
    df = spark.createDataFrame(rows, "tu_id bigint, score double, words bigint")
    assert sorted(r.tu_id for r in selection.select_by_budget(df, 100).collect()) == [2, 6, 2**60 + 1, 2**60 + 2]
    assert [r.tu_id for r in selection.select_by_budget(df, 5).collect()] == [2]
    report = {r.budget: (r.units, r.words, r.shortfall) for r in selection.budget_report(df, [5, 12, 100]).collect()}
    assert report == {5: (1, 5, 0), 12: (2, 10, 2), 100: (4, 20, 80)}


def test_long_units_enter_the_lexicon(spark):
    long = lambda i, a: " ".join([f"{a}{chr(97 + k // 10)}{chr(97 + k % 10)}" for k in range(90)] + [f"only{a}{'xyz'[i]}"])
    rows = [(i, long(i, "s"), long(i, "t")) for i in range(3)]
    found = fixtures.learn_lexicon(spark.createDataFrame(rows, "tu_id bigint, src string, tgt string"), min_count=3).collect()
    assert len(found) == 90 and {r.n for r in found} == {3}


def test_large_lexicons_give_the_same_overlap(spark, monkeypatch):
    docs = spark.createDataFrame([(1, "uno due tre due", "de"), (2, "one two three two", "en")], "doc_id bigint, text string, lang string")
    lexicon = fixtures.rank_lexicon(docs)
    units = spark.createDataFrame([(1, "one two two x", "uno due y"), (2, "three", "three"), (3, None, "")], "tu_id bigint, src string, tgt string")
    small = sorted(map(tuple, fixtures.overlap_parts(units, lexicon).collect()))
    monkeypatch.setattr(fixtures, "BROADCAST_WORDS", 2)
    assert sorted(map(tuple, fixtures.overlap_parts(units, lexicon).collect())) == small


def test_rules_take_any_detector(spark):
    from tufilter.operators import langid, rules

    units = spark.createDataFrame([(1, "a b c d e f g h i j", "k l m n o p q r s t", "en", "de")], "tu_id bigint, src string, tgt string, src_lang string, tgt_lang string")
    told = units.withColumns({"src_det": F.lit("en"), "tgt_det": F.lit("de")})
    assert rules.apply_rules(told, detected=True).first().passed and not rules.apply_rules(units).first().passed
    found = units.select(langid.detect_by_stopwords(F.lit("der die das the")).alias("a"), langid.detect_by_stopwords(F.lit("the of der die das"), 6).alias("b")).first()
    assert (found.a, found.b) == ("de", "en")


def test_trained_detector_is_narrow_and_equals_joins(spark, monkeypatch):
    from tufilter.operators import langid

    docs = spark.createDataFrame(
        [(1, "the cat and the dog", "en"), (2, "der Hund und die Katze", "de"), (3, None, "en"), (4, "123 ...", "de"), (5, "le chat et le chien", "fr"), (None, "the dog", "en"), (5, "\u0416", None), (7, "\u0416\u0416", None), (8, "das the", None)] * 2,
        "doc_id bigint, text string, lang string",
    )
    model = langid.train_langid(docs)
    units = docs.select("doc_id", F.col("text").alias("src"), F.reverse("text").alias("tgt"))
    detect = lambda: langid.detect_language(docs, "doc_id", "text", model)
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "gram" not in plan(detect()) and "Exchange" not in plan(langid.with_detected(units.coalesce(1), model).select("src_det"))
    sides = {(r.src, r.src_det, r.tgt_det) for r in langid.with_detected(units, model).collect()}
    assert len(sides) == 9 and (None, "und", "und") in sides and ("der Hund und die Katze", "de", "de") in sides
    got = sorted(detect().collect(), key=str)
    monkeypatch.setattr(langid, "BROADCAST_GRAMS", 0)
    assert [(r.doc_id, r.lang_pred, r.score and round(r.score, 5)) for r in got] == [(r.doc_id, r.lang_pred, r.score and round(r.score, 5)) for r in sorted(detect().collect(), key=str)]


def test_dedupe_pairs(spark):
    df = spark.createDataFrame([(3, "A  b", "c"), (1, "a b", "C"), (2, "a b", "d"), (4, None, None), (5, "", "")], "tu_id bigint, src string, tgt string")
    assert sorted(r.tu_id for r in diversity.dedupe_pairs(df).collect()) == [1, 2, 4]
    scored = df.withColumn("rank_score", F.col("tu_id") / 10)
    assert sorted(r.tu_id for r in diversity.dedupe_pairs(scored, "rank_score").collect()) == [2, 3, 5]


def test_planted_units_without_noise_align_fully(spark):
    docs = spark.createDataFrame([(1, "uno due tre due", "de"), (2, "one two three two", "en"), (3, "", "de"), (4, None, "en")], "doc_id bigint, text string, lang string")
    lexicon = fixtures.rank_lexicon(docs)
    assert {(r.tgt_word, r.src_word) for r in lexicon.collect()} == {("due", "two"), ("tre", "one"), ("uno", "three")}
    plants = fixtures.planted(docs, lexicon)
    assert [r.clean_src for r in plants.collect()] == ["three two one two"]
    scored = fixtures.surrogate_align_score(plants.select(F.lit(1).alias("tu_id"), F.col("clean_src").alias("src"), "tgt"), lexicon).first()
    assert scored.overlap == 1.0


def test_lexicon_from_co_occurrence(spark):
    rows = [(i, f"red {a} house", f"rot {b} haus") for i, (a, b) in enumerate([("big", "groß"), ("old", "alt"), ("big", "groß"), ("old", "alt"), ("big", "groß"), ("old", "alt")])]
    found = fixtures.learn_lexicon(spark.createDataFrame(rows, "tu_id bigint, src string, tgt string"), min_count=3)
    best = {r.src_word: r.tgt_word for r in found.collect()}
    assert best["big"] == "groß" and best["old"] == "alt"


def test_streams_give_the_batch_result(spark, tmp_path):
    rows = [(i, f"the cat of house {i} and the dog in it was on a mat", f"der hund {i} und die katze ist nicht mit dem haus von der stadt" if i % 3 else "kurz", "s%d" % (i % 2)) for i in range(20)]
    df = spark.createDataFrame(rows, "tu_id bigint, src string, tgt string, source string")
    df.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = streams.unit_stream(spark, str(tmp_path / "in"), "tu_id bigint, src string, tgt string, source string")
    got = {r.tu_id: r.score for r in streams.drain(streams.score_stream(stream).select("tu_id", "score"), "t1").collect()}
    assert got == {r.tu_id: r.score for r in rules.apply_rules(df).collect()}
    budget = streams.running_budget(stream.select(F.col("tu_id").alias("id"), "source", F.lit(10).cast("long").alias("words")), 45)
    taken = streams.drain(budget, "t2").groupBy("source").agg(F.sum("words").alias("w")).collect()
    assert {r.source: r.w for r in taken} == {"s0": 40, "s1": 40}


def test_stream_duplicates_and_late_events(spark, tmp_path):
    rows = [("2024-01-01 00:10:00", "A b", "c", "view"), ("2024-01-01 00:20:00", "a b", "C", "error"), ("2024-01-01 01:10:00", "x", "y", "view")]
    df = spark.createDataFrame(rows, "ts string, src string, tgt string, event_type string").withColumn("ts", F.to_timestamp("ts"))
    df.coalesce(1).write.parquet(str(tmp_path / "in"))
    read = lambda: streams.unit_stream(spark, str(tmp_path / "in"), "ts timestamp, src string, tgt string, event_type string")
    assert streams.drain(streams.dedupe_stream(read()), "t3").count() == 2
    hours = streams.drain(streams.acceptance(read(), F.window("ts", "1 hour"), delay=None), "t4", "complete")
    assert sorted((r.units, r.accepted) for r in hours.collect()) == [(1, 1), (2, 1)]
    sliding = streams.acceptance(df, F.window("ts", "1 hour", "30 minutes"), delay=None)
    assert sliding.agg(F.sum("units")).first()[0] == 6
    assert streams.acceptance(df, F.session_window("ts", "15 minutes"), delay=None).count() == 2


def test_recall_of_the_bucketed_search_is_that_of_its_pairs_and_copies_no_vector(spark, monkeypatch):
    rng = np.random.default_rng(5)
    m = rng.standard_normal((700, 16))
    m[350:] = m[:350] + 0.9 * rng.standard_normal((350, 16))
    vectors = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(m)], "vec_id bigint, embedding array<double>")
    monkeypatch.setattr(diversity, "PART_BYTES", 30_000)  # three parts
    exact = {(r.a, r.b): r.cosine for r in diversity.close_pairs_exact(vectors, 0.3).collect()}
    unit = m / np.linalg.norm(m, axis=1)[:, None]
    want = {(int(a), int(b)) for a, b in zip(*np.nonzero(np.triu(unit @ unit.T, 1) > 0.3))}
    assert set(exact) == want
    found = {(r.a, r.b) for r in diversity.close_pairs_lsh(vectors, 0.3, recall=0.6, block=64).collect()}
    got = {r.tau: (r.pairs, r.found) for r in diversity.lsh_recall(vectors, [0.3, 0.5], recall=0.6).collect()}
    above = lambda t: {p for p, c in exact.items() if c > t}
    assert got == {t: (len(above(t)), len(above(t) & found)) for t in (0.3, 0.5)}
    assert 0 < got[0.3][1] < got[0.3][0]
    plan = diversity.close_pairs_exact(vectors, 0.3)._jdf.queryExecution().toString()
    assert "Exchange" not in plan and "FlatMapGroups" not in plan


def test_planted_units_and_overlap_move_no_tokens(spark):
    docs = spark.createDataFrame([(1, "uno due, tre due\nx 5", "de"), (2, "one two three two", "en"), (3, "", "de"), (4, None, "en")], "doc_id bigint, text string, lang string")
    lexicon = fixtures.rank_lexicon(docs)
    plants = fixtures.planted(docs, lexicon)
    assert "Exchange" not in plants._jdf.queryExecution().executedPlan().toString()
    level = F.element_at(F.array(*[F.lit(v) for v in fixtures.NOISE_LEVELS]), (fixtures.hash_number("lvl:", F.col("doc_id"), ":", F.col("line")) % 5 + 1).cast("int"))
    joined = fixtures._planted_by_joins(fixtures.lines(docs, "de").withColumnRenamed("seg", "tgt"), lexicon, level)
    assert sorted(map(tuple, plants.select(*joined.columns).collect())) == sorted(map(tuple, joined.collect()))
    units = plants.select(F.col("line").alias("tu_id"), "src", "tgt")
    assert "Exchange" not in fixtures.surrogate_align_score(units.localCheckpoint(), lexicon)._jdf.queryExecution().executedPlan().toString()


def test_documents_are_numbered_without_moving_their_texts(spark):
    from tufilter.sources.tables import numbered_by_id, ordinal

    ids = [-40000, -3, 0, 1, 7, 8, 9, 32767, 32768, 99999, 10**12]
    df = spark.createDataFrame([(i, f"t{i}") for i in ids], "id bigint, text string")
    found = numbered_by_id(df.repartition(3), "id", "n")
    assert sorted((r.id, r.n) for r in found.collect()) == [(v, i + 1) for i, v in enumerate(ids)]
    twice = df.unionByName(df.filter("id = 7"))
    assert sorted(r.n for r in numbered_by_id(twice, "id", "n").collect()) == list(range(1, 13))
    assert ordinal(df, ["id"], [F.floor(F.col("id") / 4096)], "n").count() == len(ids)


def test_close_pairs_are_decided_beside_packed_vectors_or_by_joins(spark, monkeypatch):
    rng = np.random.default_rng(5)
    base = rng.integers(0, 4, (12, 20))
    rows = [(i, [float(x) for x in base[i % 12] + (rng.random(20) < 0.1) * (0.5 if i % 2 else 1)]) for i in range(90)] + [(90, [0.0] * 20)]
    vectors = spark.createDataFrame(rows, "tu_id bigint, vec array<double>")
    want = {(r.a, r.b): round(r.cosine, 9) for r in diversity.close_pairs_exact(vectors, 0.9, "tu_id", "vec").collect()}
    for limit, tile in ((diversity.BESIDE_BYTES, 1024), (0, 1024), (diversity.BESIDE_BYTES, 7)):
        monkeypatch.setattr(diversity, "BESIDE_BYTES", limit)
        monkeypatch.setattr(diversity, "TILE", tile)
        found = diversity.close_pairs_lsh(vectors, 0.9, "tu_id", "vec", bits=2, recall=0.999999, block=1 << 20)
        assert {(r.a, r.b): round(r.cosine, 9) for r in found.collect()} == want
    assert diversity.bits_for(1000, 6) == 6 and diversity.bits_for(1_200_000, 6) == 8


def test_the_driver_keeps_no_copy_of_a_packed_lexicon(spark):
    """The mixed fixture packs its lexicon once and does not read it back."""
    lexicon = spark.createDataFrame([(1, "the", "der"), (2, "house", "haus")], "r bigint, src_word string, tgt_word string")
    docs = spark.createDataFrame([(1, "der haus 7", "de")], "doc_id bigint, text string, lang string")
    shared = fixtures.pack(lexicon)
    assert shared.is_ranked and not hasattr(shared.packed, "_value")
    assert fixtures.planted(docs, lexicon, shared).first().clean_src == "the house 7"
    assert not hasattr(shared.packed, "_value")


def test_a_written_table_leaves_no_shuffle_files(spark):
    import time

    from tufilter.sources.tables import materialize

    blocks = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    shuffles = lambda: {b.toString() for b in map(blocks.getAllBlocks().apply, range(blocks.getAllBlocks().size())) if "shuffle_" in b.toString()}
    before = shuffles()
    made = materialize(spark.range(5000).selectExpr("id % 7 as k", "id").groupBy("k").agg(F.sum("id").alias("s")), "sums")
    until = time.time() + 20
    while shuffles() - before and time.time() < until:
        time.sleep(0.2)
    assert not shuffles() - before
    assert made.count() == 7


def _alike(n: int, seed: int) -> np.ndarray:
    rng = np.random.default_rng(seed)
    return rng.integers(0, 4, (n // 2, 20)).repeat(2, axis=0) + (rng.random((n // 2 * 2, 20)) < 0.1)


def test_passes_over_bands_join_nothing_and_write_only_close_pairs(spark, monkeypatch):
    m = _alike(120, 3).astype(float)
    vectors = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(m)], "tu_id bigint, vec array<double>")
    want = {(r.a, r.b) for r in diversity.close_pairs_exact(vectors, 0.9, "tu_id", "vec").collect()}
    written, plain = [], diversity.materialize

    def seen(df, tag):
        out = plain(df, tag)
        written.append((tag, out, df._jdf.queryExecution().optimizedPlan().toString()))
        return out

    monkeypatch.setattr(diversity, "materialize", seen)
    monkeypatch.setattr(diversity, "BESIDE_BYTES", 0)
    found = diversity.close_pairs_lsh(vectors, 0.9, "tu_id", "vec", bits=3, recall=0.999999, block=16)
    assert {(r.a, r.b) for r in found.collect()} == want and found.count() == len(want)
    assert not any("Join" in plan for _, _, plan in written)
    passes = [out for tag, out, _ in written if tag == "pairs"]
    assert len(passes) == -(-diversity.bands_for(0.9, 3, 0.999999) // diversity.PASS) > 1
    for out in passes:
        rows = [(r.a, r.b) for r in out.collect()]
        assert len(rows) == len(set(rows)) and set(rows) <= want


def test_bits_follow_from_the_work_they_leave(spark):
    assert diversity.cheapest_bits(700, 0.3, 0.6, 0.0) <= 6
    few, many, alike = (diversity.cheapest_bits(n, 0.9, 0.9999, like) for n, like in ((10_000, 0.0), (1_000_000, 0.0), (1_000_000, 0.35)))
    assert few < many < 20 and alike > 8


@pytest.mark.parametrize("size", [20, 300])
def test_packed_vectors_come_back(size):
    import pyarrow as pa

    rng = np.random.default_rng(1)
    whole = np.where(rng.random((9, size)) < 0.2, rng.integers(0, 256, (9, size)), 0).astype(float)
    whole[3] = 0
    broken = np.where(rng.random((5, size)) < 0.3, rng.standard_normal((5, size)), 0.0)
    packed = pa.concat_arrays([diversity._pack(pa.array(m.tolist())) for m in (whole, broken)])
    assert (diversity._dense(packed, size) == np.concatenate([whole, broken])).all()
    assert (diversity._dense(packed.slice(2, 8), size) == np.concatenate([whole, broken])[2:10]).all()


def test_each_close_pair_is_one_narrow_link(spark, monkeypatch):
    m = _alike(80, 4).astype(float)
    vectors = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(m)], "tu_id bigint, vec array<double>")
    pairs = diversity.close_pairs_exact(vectors, 0.9, "tu_id", "vec").localCheckpoint()
    close = {(r.a, r.b) for r in pairs.collect()}
    scores = {i: float((i * 37) % 11) for i in range(80)}
    links, plain = [], diversity.materialize
    monkeypatch.setattr(diversity, "materialize", lambda df, tag: links.append(df) or plain(df, tag) if tag == "links" else plain(df, tag))
    kept = diversity.keep_best(spark.createDataFrame(list(scores.items()), "tu_id bigint, score double"), pairs)
    assert {r.tu_id for r in kept.collect()} == greedy(scores, close)
    assert links[0].count() == len(close) > 10 and links[0].columns == ["x", "y"]
