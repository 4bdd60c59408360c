"""Readers, writers, SQL functions, table functions and the as-of join."""

import datetime as dt

import pytest

from tufilter.functions.alignment import length_score
from tufilter.functions.text import letter_words
from tufilter.operators import lm
from tufilter.plans import sqlsurface
from tufilter.sources import fixtures, units


def test_triples_and_malformed_rows(spark, tmp_path):
    (tmp_path / "t.tsv").write_text('a "b\tc d\t0.5\nx\ty\tnot a number\nonly one column\n')
    read = units.read_units(spark, str(tmp_path / "t.tsv"), "triples")
    good = units.split_malformed(read.cache(), str(tmp_path / "bad"))
    assert [(r.src, r.tgt, r.align_score, r.src_lang) for r in good.collect()] == [('a "b', "c d", 0.5, "en")]
    assert spark.read.text(str(tmp_path / "bad")).count() == 2


def test_json_aligned_and_parquet(spark, tmp_path):
    (tmp_path / "u.json").write_text('{"tu_id": 1, "src": "a", "tgt": "b", "align_score": 0.1}\n{broken\n')
    assert units.split_malformed(units.read_units(spark, str(tmp_path / "u.json"), "json").cache()).count() == 1
    (tmp_path / "a.txt").write_text("left side ||| right side\nno partner\n")
    rows = units.read_units(spark, str(tmp_path / "a.txt"), "aligned").collect()
    assert {(r.src, r.tgt) for r in rows} == {("left side", "right side"), ("no partner", None)}
    line = fixtures.tu_line(spark, "/root/testdata/sf0.001")
    line.write.parquet(str(tmp_path / "p"))
    assert units.read_units(spark, str(tmp_path / "p")).count() == line.count()
    with pytest.raises(ValueError):
        units.read_units(spark, "x", "odd")


def test_fixture_sizes(spark):
    sf = "/root/testdata/sf0.001"
    sizes = {"line": fixtures.tu_line(spark, sf).count(), "doc": fixtures.tu_doc(spark, sf).count(), "conv": fixtures.tu_conv(spark, sf).count(), "page": fixtures.tu_page(spark, sf).count()}
    assert sizes == {"line": 594, "doc": 31, "conv": 34, "page": 49}


def test_scores_and_subsets(spark, tmp_path):
    df = spark.createDataFrame([(i, (i * 7 % 10) / 10, "de") for i in range(50)], "tu_id bigint, score double, tgt_lang string")
    units.write_scores(df.repartition(5), str(tmp_path / "s"))
    parts = sorted((tmp_path / "s").glob("part-*"))
    assert [float(x) for p in parts for x in p.read_text().split()] == [(i * 7 % 10) / 10 for i in range(50)]
    units.write_subset(df, str(tmp_path / "sub"))
    back = spark.read.parquet(str(tmp_path / "sub"))
    assert back.count() == 50 and "PartitionFilters: [isnotnull(score_bucket" in back.filter("score_bucket = 3")._jdf.queryExecution().executedPlan().toString()


def test_sql_functions(spark):
    df = spark.createDataFrame([(1, "abcd", "ab"), (2, "", None)], "tu_id bigint, src string, tgt string")
    got = {r.tu_id: r.score for r in sqlsurface.sql_length_scores(spark, df).collect()}
    assert got == {r.tu_id: r.s for r in df.select("tu_id", length_score("src", "tgt").alias("s")).collect()}
    row = spark.sql("SELECT side_ratio(3, 1) AS a, side_ratio(0, 0) AS b, sigmoid(0) AS c, word_count(' a  b ') AS d").first()
    assert tuple(row) == (0.5, 0.0, 0.5, 2)
    grams = spark.sql("SELECT tu_id, g.gram FROM VALUES (1, 'A b c') t(tu_id, x), LATERAL segment_ngrams(x, 2) g").collect()
    assert [r.gram for r in grams] == ["a b", "b c"]
    parts = spark.sql("SELECT * FROM explain_unit(map('a', 2D), map('a', 0.5D, 'b', 1D))").collect()
    assert [(r.feature, r.contribution) for r in parts] == [("a", 1.0), ("b", 0.0)]
    auc = spark.createDataFrame([(0.9, 1), (0.1, 0), (0.5, 1), (0.6, 0)], "s double, g int").agg(sqlsurface.roc_auc("s", "g").alias("v")).first().v
    assert auc == 0.75


def test_vectorised_scorer(spark):
    text = spark.createDataFrame([(1, "a b a"), (2, "z"), (3, None)], "id bigint, text string")
    model = lm.train_addk(lm.ngram_counts(text.filter("id = 1"), 1), 1)
    score = sqlsurface.unigram_scorer(spark, model.probs[0].select("word", "p"), model.floor)
    got = {r.id: r.s for r in text.select("id", score(letter_words("text")).alias("s")).collect()}
    p = {r.word: r.p for r in model.probs[0].collect()}
    import math

    assert got[1] == pytest.approx((2 * math.log10(p["a"]) + math.log10(p["b"])) / 3) and got[2] == pytest.approx(math.log10(model.floor))


def test_as_of_join(spark):
    t = lambda d, h: dt.datetime(2024, 1, d, h)
    versions = spark.createDataFrame([("a", t(1, 5), 1), ("a", t(1, 9), 2), ("a", t(3, 5), 3), ("b", t(2, 0), 9)], "g string, ts timestamp, version int")
    events = [("a", t(1, 4)), ("a", t(1, 5)), ("a", t(1, 8)), ("a", t(2, 1)), ("a", t(3, 1)), ("a", t(3, 6)), ("a", t(9, 6)), ("b", t(1, 1)), ("b", t(2, 3)), ("c", t(1, 1))]
    rows = sqlsurface.latest_version(spark.createDataFrame(events, "g string, ts timestamp"), versions, "g").collect()
    got = {(r.g, r.ts): r.version for r in rows}
    assert [got[e] for e in events] == [None, 1, 1, 2, 2, 3, 3, None, 9, None]
    assert len(rows) == len(events)
