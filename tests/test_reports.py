"""Reports, costs, late rows and interval joins."""

from pyspark.sql import functions as F

from tufilter.operators import lm, reports
from tufilter.operators.features import FeatureConfig, assemble_features, feature_names
from tufilter.streaming import units as streams


def test_cube_histogram_quantiles_and_tops(spark):
    docs = spark.createDataFrame([("a", "en", "x y"), ("a", "de", "z"), ("b", "en", None)], "source string, lang string, text string")
    rows = {(r.source, r.lang, r.level): (r.docs, r.kept, r.words) for r in reports.source_report(docs, F.col("lang") == "en").collect()}
    assert rows[(None, None, 3)] == (3, 2, 3) and rows[("a", None, 1)] == (2, 1, 3) and rows[(None, "en", 2)] == (2, 2, 2)
    values = spark.range(100).select(F.col("id"), (F.col("id") / 10 - 5).alias("v"), (F.col("id") % 2).alias("g"))
    bins = {r.bin: r.units for r in reports.histogram(values, "v", 1.0, -3.0, 3.0).collect()}
    assert sum(bins.values()) == 100 and bins[-3] == 30
    q = {r.g: r.quantiles for r in reports.quantiles(values, "v", ["g"], [0.5]).collect()}
    assert abs(q[0][0]) < 0.3
    assert {r.id for r in reports.best_per_group(values, "g", "v", "id", 2).collect()} == {99, 98, 97, 96}


def test_cost_of_a_run(spark):
    cost = reports.run_cost(spark, lambda: spark.range(10_000).groupBy((F.col("id") % 100).alias("k")).count())
    assert cost["rows"] == 100 and cost["shuffle_bytes"] > 0 and cost["stages"] >= 2


def test_unknown_words_can_be_left_out(spark):
    text = spark.createDataFrame([(1, "a b c d")], "id bigint, text string")
    model = lm.train_kn(lm.ngram_counts(text, 2), 2)
    held = spark.createDataFrame([(1, "a zz b")], "id bigint, text string")
    both = lm.perplexity(held, ["id"], model).first()
    known = lm.perplexity(held, ["id"], model, unknown="exclude").first()
    assert both.n_tokens == 4 and known.n_tokens == 3 and known.ppl < both.ppl


def test_missing_scores_can_be_marked(spark):
    df = spark.createDataFrame([(1, "a", "b", "en", "de", None), (2, "a", "b", "en", "de", 0.5)], "tu_id bigint, src string, tgt string, src_lang string, tgt_lang string, align_score double")
    config = FeatureConfig(groups=("alignment",), indicator=True)
    got = {r.tu_id: (r.align_score, r.align_score_missing) for r in assemble_features(df, config).collect()}
    assert got == {1: (0.0, 1.0), 2: (0.5, 0.0)} and feature_names(config)[-1] == "align_score_missing"


def test_late_scores_join_and_late_rows(spark, tmp_path):
    units = spark.createDataFrame([(1, "2024-01-01 00:00:00"), (2, "2024-01-01 00:05:00")], "tu_id bigint, ts string").withColumn("ts", F.to_timestamp("ts"))
    scores = spark.createDataFrame([(1, 0.9, "2024-01-01 00:20:00"), (2, 0.8, "2024-01-01 05:00:00")], "tu_id bigint, score double, ts string").withColumn("ts", F.to_timestamp("ts"))
    units.write.parquet(str(tmp_path / "u")), scores.write.parquet(str(tmp_path / "s"))
    joined = streams.join_late_scores(streams.unit_stream(spark, str(tmp_path / "u"), units.schema), streams.unit_stream(spark, str(tmp_path / "s"), scores.schema))
    assert [(r.tu_id, r.score) for r in streams.drain(joined, "late").collect()] == [(1, 0.9)]
