"""Every query gets k neighbours if there are as many others."""

import numpy as np
from pyspark.sql import functions as F

from tufilter.llm.ann import PostingConfig, exact_search, search


def test_isolated_vectors_get_k_neighbours(spark):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(600, 8))
    x[:40] = 50.0 * rng.normal(size=(40, 8))  # each far from all others
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    frame = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = search(frame, F.col("vec_id") < 60, 10, config=PostingConfig(list_rows=5)).collect()
    assert {q: sum(r.query_id == q for r in got) for q in range(60)} == {q: 10 for q in range(60)}
    few = frame.filter("vec_id < 7")
    got = search(few, F.lit(True), 10, config=PostingConfig(list_rows=1)).collect()
    assert sorted((r.query_id, r.rank, r.vec_id) for r in got) == sorted(r[:3] for r in exact_search(few, F.lit(True), 10))


def test_repeated_ids_do_not_take_places(spark):
    rows = [(1, [0.0, 1.0])] * 300 + [(2, [0.0, 1.0])] * 300 + [(i, [float(i), 5.0]) for i in range(3, 40)]
    got = search(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>"), F.col("vec_id") == 1, 10, config=PostingConfig(list_rows=20)).collect()
    assert sorted(r.rank for r in got) == list(range(1, 11)) and len({r.vec_id for r in got}) == 10
