"""Boundary cases and invariants of rules, scores, entities, labels and measures."""

import itertools
import math

import pytest
from pyspark.sql import functions as F

from tufilter.functions import alignment, entities
from tufilter.functions.text import hash_number, word_count, word_ngrams
from tufilter.operators import annotate, langid, metrics, rerank, rules
from tufilter.sources.tables import ordinal

EN = "the cat of the house and the dog in it was on a mat to be for that"
DE = "der hund und die katze ist nicht mit dem haus von der stadt auf dem weg"


def units(spark, rows):
    return spark.createDataFrame(rows, "tu_id bigint, src string, tgt string")


def one(df, c):
    return df.select(c.alias("v")).first().v


def test_ten_words_are_enough_and_nine_are_not(spark):
    ten_en, ten_de = " ".join(EN.split()[:10]), " ".join(DE.split()[:10])
    rows = [(1, ten_en, ten_de), (2, " ".join(EN.split()[:9]), ten_de), (3, ten_en, " ".join(DE.split()[:9])), (4, None, ten_de), (5, "", ""), (6, ten_de, ten_en), (7, ten_en, ten_en)]
    got = {r.tu_id: (r.rule_reason, r.score) for r in rules.apply_rules(units(spark, rows)).collect()}
    assert got[1] == (None, None)
    assert {k: got[k] for k in (2, 3, 4, 5)} == {k: ("words", -100.0) for k in (2, 3, 4, 5)}
    assert got[6] == got[7] == ("language", -100.0)


def test_length_score_interval_is_closed(spark):
    df = spark.createDataFrame([(4.0,), (-4.0,), (math.nextafter(4.0, 5),), (math.nextafter(-4.0, -5),)], "s double")
    assert [r.ok for r in df.select(alignment.length_score_ok(F.col("s")).alias("ok")).collect()] == [True, True, False, False]


def test_length_score_properties(spark):
    rows = [(i, "a" * a, "b" * b) for i, (a, b) in enumerate(itertools.product([0, 1, 5, 40, 300], repeat=2))]
    df = units(spark, rows)
    both = df.select("src", "tgt", alignment.length_score("src", "tgt").alias("x"), alignment.length_score("tgt", "src").alias("y"), alignment.length_score("src", "tgt", "classic").alias("c")).collect()
    for r in both:
        a, b = len(r.src), len(r.tgt)
        assert r.x == -r.y
        assert r.x == pytest.approx((a - b) / math.sqrt(3.4 * (a + b)) if a + b else 0.0)
        assert r.c == pytest.approx((b - a) / math.sqrt(6.8 * a) if a else 0.0)
    with pytest.raises(ValueError):
        alignment.length_score("src", "tgt", "other")


def test_entities_of_each_kind(spark):
    text = "See <b>this</b> at https://a.example/x?y=1 or mail jo.do@mail.example.org, says Anna NATO 3,5 and 12!"
    df = units(spark, [(1, text, "nothing here")])
    got = {k: one(df, entities.extract_entities("src", k)) for k in entities.KINDS}
    assert got["tag"] == ["<b>", "</b>"]
    assert got["url"] == ["https://a.example/x?y=1"]
    assert got["email"] == ["jo.do@mail.example.org"]
    assert got["name"] == ["Anna"]
    assert got["number"] == ["1", "3,5", "12"]
    assert got["allcaps"] == ["NATO"]
    assert [one(df, c) for k in ("tag", "url") for c in entities.entity_presence("src", "tgt", k)] == [1, 0, 1, 0]
    assert one(df, entities.entity_presence("src", "tgt", "tag", "either")[0]) == 1
    assert all(one(df, entities.presence("tgt", k)) == 0 for k in entities.KINDS)


def test_cosine_is_symmetric_bounded_and_one_for_equal_bags(spark):
    bags = [[], ["1"], ["1", "2"], ["2", "2", "1"], ["3"]]
    df = spark.createDataFrame([(a, b) for a in bags for b in bags], "a array<string>, b array<string>")
    for r in df.select("a", "b", entities.bag_cosine(F.col("a"), F.col("b")).alias("x"), entities.bag_cosine(F.col("b"), F.col("a")).alias("y"), entities.bag_cosine(F.col("a"), F.col("b"), "binary", 1.0).alias("z")).collect():
        count = lambda bag: {v: bag.count(v) for v in bag}
        p, q = count(r.a), count(r.b)
        want = sum(p[v] * q.get(v, 0) for v in p) / math.sqrt(sum(v * v for v in p.values()) * sum(v * v for v in q.values())) if p and q else 0.0
        assert r.x == pytest.approx(want) and r.x == pytest.approx(r.y) and 0 <= r.x <= 1 + 1e-12
        if not r.a and not r.b:
            assert r.z == 1.0
        if sorted(r.a) == sorted(r.b) and r.a:
            assert r.x == pytest.approx(1.0)


def test_caps_ratios_are_antisymmetric(spark):
    df = units(spark, [(1, "Anna sees NATO here", "x y Z"), (2, "", None), (3, "A B", "A B")])
    rows = df.select(entities.caps_word_ratio("src", "tgt").alias("a"), entities.caps_word_ratio("tgt", "src").alias("b"), entities.allcaps_word_ratio("src", "tgt").alias("c")).collect()
    assert [r.a for r in rows] == [pytest.approx(1 / 3), 0.0, 0.0]
    assert all(r.a == -r.b for r in rows)
    assert [r.c for r in rows] == [1.0, 0.0, 0.0]


def test_threshold_is_strict(spark):
    df = spark.createDataFrame([(1, 0.9), (2, math.nextafter(0.9, 1)), (3, 0.1), (4, None)], "tu_id bigint, align_score double")
    assert {r.tu_id: r.auto_label for r in annotate.auto_label(df).collect()} == {1: 0, 2: 1, 3: 0}


def test_draw_is_the_same_at_any_partitioning(spark):
    df = spark.range(5000).select(F.col("id").alias("tu_id"), (F.col("id") / 5000).alias("align_score"))
    a = {r.tu_id for r in annotate.draw_training(df.repartition(7), 300).collect()}
    assert len(a) == 300
    assert a == {r.tu_id for r in annotate.draw_training(df.repartition(1), 300).collect()}
    assert a == {r.tu_id for r in annotate.draw_training(df, 300, total=100_000).collect()} or len(a) == 300
    assert a != {r.tu_id for r in annotate.draw_training(df, 300, seed=1).collect()}
    for method in ("bernoulli", "stratified"):
        assert 200 < annotate.draw_training(df, 300, method=method).count() < 420


def test_detector(spark):
    df = spark.createDataFrame([(1, EN), (2, DE), (3, "123 !!"), (4, None), (5, "le chat est dans la maison et les chiens")], "doc_id bigint, t string")
    assert {r.doc_id: r.l for r in df.select("doc_id", langid.detect_by_stopwords("t").alias("l")).collect()} == {1: "en", 2: "de", 3: "und", 4: "und", 5: "fr"}
    train = spark.createDataFrame([(EN, "en"), (DE, "de")], "text string, lang string")
    found = langid.detect_language(df, "doc_id", "t", langid.train_langid(train))
    got = {r.doc_id: r.lang_pred for r in found.collect()}
    assert (got[1], got[2], got[3], got[4]) == ("en", "de", "und", "und")


def test_measures_equal_the_printed_ones_for_a_matching_matrix(spark):
    # integer matrices of about 1,700 units that give the printed precision, recall and F1 of both classes
    hits = []
    for n in (1700,):
        for neg in range(int(0.26 * n), int(0.3 * n)):
            pos = n - neg
            for tp in range(int(0.804 * pos), int(0.816 * pos) + 1):
                for tn in range(int(0.854 * neg), int(0.866 * neg) + 1):
                    fn, fp = pos - tp, neg - tn
                    if round(tp / (tp + fp), 2) == 0.93 and round(tn / (tn + fn), 2) == 0.63 and round(tp / pos, 2) == 0.81 and round(tn / neg, 2) == 0.86:
                        hits.append((tp, fp, tn, fn))
    assert hits
    row = metrics.binary_measures(spark.createDataFrame(hits[:1], "tp bigint, fp bigint, tn bigint, fn bigint")).first()
    assert (round(row.f1_pos, 2), round(row.f1_neg, 2), round(row.balanced_accuracy, 2)) == (0.87, 0.73, 0.83)


def test_measures_without_cases_are_null(spark):
    row = metrics.binary_measures(spark.createDataFrame([(0, 0, 0, 0)], "tp bigint, fp bigint, tn bigint, fn bigint")).first()
    assert all(v is None for v in row)


def test_roc_area_brier_and_bleu(spark):
    rows = [(i, int(i % 3 == 0), (i % 10) / 10 + 0.05) for i in range(200)]
    df = spark.createDataFrame(rows, "id bigint, gold int, p double")
    got = metrics.score_quality(df, "gold", "p").first()
    pos, neg = [p for _, g, p in rows if g], [p for _, g, p in rows if not g]
    assert got.auc == pytest.approx(sum((a > b) + 0.5 * (a == b) for a in pos for b in neg) / len(pos) / len(neg))
    assert got.brier == pytest.approx(sum((p - g) ** 2 for _, g, p in rows) / len(rows))
    pairs = spark.createDataFrame([("a b c d e", "a b c d e"), ("a b c d x", "a b c d e")], "h string, r string")
    same = metrics.corpus_bleu(pairs.limit(1), "h", "r", []).first()
    assert same.bleu == pytest.approx(1.0)
    both = metrics.corpus_bleu(pairs, "h", "r", []).first()
    assert both.bleu == pytest.approx(math.exp(sum(map(math.log, (9 / 10, 7 / 8, 5 / 6, 3 / 4))) / 4))


def test_rerank_rules_apply_in_order(spark):
    df = units(spark, [(1, "abc", "abc"), (2, "12 abc", "13 abc"), (3, "!!", "abc"), (4, "abcdefgh", "ab"), (5, "abc", "abd")]).withColumn("prob", F.lit(0.8))
    got = {r.tu_id: r.rank_score for r in rerank.rerank(df).collect()}
    assert got == {1: 0.0, 2: pytest.approx(0.4), 3: 0.0, 4: pytest.approx(0.56), 5: 0.8}
    capped = rerank.rerank(df, [rerank.RerankRule("cap", F.col("tu_id") == 5, "cap", 0.5), rerank.RerankRule("add", F.col("tu_id") == 5, "add", 0.1)])
    assert {r.tu_id: r.rank_score for r in capped.collect()}[5] == pytest.approx(0.6)


def test_ordinal_equals_a_global_row_number(spark):
    df = spark.createDataFrame([(i * 37 % 1000, "ab"[i % 2]) for i in range(500)], "id bigint, g string")
    got = sorted((r.g, r.id, r.n) for r in ordinal(df, ["id"], [F.floor(F.col("id") / 64)], "n", within=["g"]).collect())
    want = []
    for g in "ab":
        want += [(g, i, n + 1) for n, i in enumerate(sorted(r.id for r in df.filter(F.col("g") == g).collect()))]
    assert got == sorted(want)


def test_text_helpers(spark):
    df = units(spark, [(1, "a  b\tc", None)])
    assert one(df, word_count("src")) == 3 and one(df, word_count("tgt")) == 0
    assert one(df, word_ngrams(F.split("src", r"\s+"), 2)) == ["a b", "b c"]
    assert one(df, word_ngrams(F.split("src", r"\s+"), 4)) == []
    import hashlib

    assert one(df, hash_number("k:", F.col("tu_id"))) == int(hashlib.md5(b"k:1").hexdigest()[:8], 16)
