"""The pipeline's stages: contract of their columns, their decisions by brute force, and empty input."""

import hashlib
import re

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tests.llm.test_neardup import slow_kept
from tests.llm.test_text_operators import slow_words
from tufilter.llm.common import materialize
from tufilter.llm.queries import llm_oracle_sql, llm_queries, tokenizer_path

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = {"documents": docs}
    for name, stage in corpus_pipeline.STAGES:
        docs = materialize(stage(spark, docs, SF), name)
        out[name] = docs
    return out


def test_stages_keep_columns_and_shrink(stages):
    names = list(stages)
    for before, after in zip(names[:-2], names[1:-1]):
        assert stages[after].columns == stages["documents"].columns
        assert stages[after].join(stages[before], stages[before].columns, "left_anti").count() == 0
    assert stages["bpe_encoding"].count() == stages["benchmark_decontamination"].count() > 0


def test_quality_and_language_keep_good_documents(spark, stages):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    kept = stages["quality_classifier"].select("doc_id", F.lit(1).alias("k"))
    good = labels.filter("quality = 1").join(kept, "doc_id", "left").agg(F.avg(F.coalesce("k", F.lit(0)))).first()[0]
    bad = labels.filter("quality = 0").join(kept, "doc_id", "left").agg(F.avg(F.coalesce("k", F.lit(0)))).first()[0]
    assert good > 0.95 and bad < 0.5
    assert stages["language_id"].count() >= 0.97 * stages["quality_classifier"].count()


def test_near_dedup_equals_brute_force(stages):
    want = slow_kept([(r.doc_id, r.text) for r in stages["language_id"].collect()])
    assert {r.doc_id for r in stages["simhash_near_dedup"].collect()} == want


def test_decontamination_equals_brute_force(spark, stages):
    items = [slow_words(r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    windows = {tuple(w[i : i + min(10, len(w))]) for w in items for i in range(max(0, len(w) - 9) or 1) if w}
    sizes = {len(w) for w in windows}
    hit = lambda t: any(tuple(w[i : i + k]) in windows for w in [slow_words(t)] for k in sizes for i in range(len(w) - k + 1))
    want = {r.doc_id for r in stages["simhash_near_dedup"].collect() if not hit(r.text)}
    assert {r.doc_id for r in stages["benchmark_decontamination"].collect()} == want


def test_encoding_equals_the_library(stages):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokenizer_path())
    texts = {r.doc_id: r.text for r in stages["benchmark_decontamination"].collect()}
    for r in stages["bpe_encoding"].collect():
        assert r.ids == library.encode(texts[r.doc_id], add_special_tokens=False).ids and r.n_tokens == len(r.ids)


def test_odd_and_empty_documents_pass_through(spark, tmp_path):
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{SF}/{t}.parquet").write.parquet(f"{tmp_path}/{t}.parquet")
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint, quality_score string, fp int"
    rows = [(1, None, None, None, None, "x", 1), (2, "", "en", "s", 0, "x", 1), (None, "some plain words of text here", "en", "s", 1, "x", 1), (3, "123 456", "en", "s", 7, "x", 1)] + [(4, "a text that is written twice", "en", "s", 1, "x", 1)] * 2
    for data in (rows, []):
        docs = spark.createDataFrame(data, schema)
        for name, stage in corpus_pipeline.STAGES:
            docs = materialize(stage(spark, docs, str(tmp_path)), name)
        assert docs.count() <= len(data)
        assert docs.filter("doc_id = 4").count() <= 1


def test_queries_and_sql(spark):
    names = set(llm_queries())
    assert {int(n[2:].split("_")[0]) for n in names} == set(range(1, 11))
    assert set(llm_oracle_sql()) <= names


def test_rollup_totals_equal_the_library(spark):
    from collections import Counter

    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokenizer_path())
    name = next(n for n in llm_queries() if n.startswith("op7_"))
    documents, tokens = Counter(), Counter()
    for r in spark.read.parquet(f"{SF}/documents.parquet").collect():
        key = (r.source, r.lang, "word_bpe_49k")
        documents[key] += 1
        tokens[key] += len(library.encode(r.text or "", add_special_tokens=False).ids)
        if r.source != "src1":
            key = (r.source, r.lang, "words-1")
            documents[key] += 1
            tokens[key] += len(re.findall(r"[^ \t\n\x0b\f\r]+", r.text or ""))
    got = {(r.source, r.lang, r.tokenizer): (r.n_docs, r.n_tokens) for r in llm_queries()[name](spark, SF).collect()}
    assert got == {k: (documents[k], tokens[k]) for k in documents}


def test_contract_of_bpe_digests(spark):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokenizer_path())
    name = next(n for n in llm_queries() if n.startswith("op8_"))
    got = {r.doc_id: r for r in llm_queries()[name](spark, SF).collect()}
    for r in spark.read.parquet(f"{SF}/documents.parquet").collect():
        ids = library.encode(r.text or "", add_special_tokens=False).ids
        row = got[r.doc_id]
        assert row.n_tokens == len(ids)
        assert row.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert row.decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()
