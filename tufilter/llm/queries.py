"""Queries opN_<name> over the given tables, and the DuckDB SQL that gives the same rows where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tufilter.llm.common import held_out, read_table


def op1_region_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tufilter.llm.html_extract import extract_text

    pages = read_table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return extract_text(pages, into="text").select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


def op2_compression_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of every document; ``predicted`` is 1 from 0.3 on."""
    from tufilter.llm.quality import HOLD_MODULUS, HOLD_REMAINDER, fit_quality, score_quality

    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_quality(docs, read_table(spark, sf_dir, "labels"))
    return score_quality(docs, model, 0.3).select(
        "doc_id", held_out(F.col("doc_id"), HOLD_MODULUS, HOLD_REMAINDER).alias("held_out"), F.col("quality_score").alias("score"), F.col("quality_pred").alias("predicted")
    )


def op3_string_kernel_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tufilter.llm.toxicity import HOLD_MODULUS, HOLD_REMAINDER, fit_toxicity, score_toxicity

    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_toxicity(docs, read_table(spark, sf_dir, "labels"))
    return score_toxicity(docs, model, 0.5).select(
        "doc_id", held_out(F.col("doc_id"), HOLD_MODULUS, HOLD_REMAINDER).alias("held_out"), F.col("toxicity_score").alias("score"), F.col("toxicity_pred").alias("predicted")
    )


def op4_balanced_postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tufilter.llm.ann import search

    return search(read_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0, k=10)


def op5_covering_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tufilter.llm.simhash import hex_fingerprint, near_duplicates

    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    return near_duplicates(docs, width=3, radius=3).select("doc_id", hex_fingerprint(F.col("fp")).alias("fingerprint"), "component_id")


def op6_content_addressed_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tufilter.llm.warc import read_records, write_archive

    archive = write_archive(read_table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return read_records(archive).select(F.col("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", "refers_to")


def op7_delta_token_rollups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals after four commits: insert run-of-non-blank counts as a first estimate under the tokenizer's name, revise
    them to the tokenizer's own counts, insert the estimates under a second version, delete one source from that; the
    revision is committed twice and counts once."""
    from tufilter.llm.bpe import build_lexicon, count_tokens, frequent_words, load_word_bpe
    from tufilter.llm.common import materialize, scratch_path
    from tufilter.llm.rollups import TokenRollup, deletes, inserts, revisions

    docs = read_table(spark, sf_dir, "documents")
    words = F.regexp_count(F.coalesce("text", F.lit("")), F.lit(r"\S+")).cast("long").alias("words")
    bpe = load_word_bpe(tokenizer_path())
    counted = materialize(count_tokens(docs.select("source", "lang", words, "text"), bpe, build_lexicon(bpe, frequent_words(docs, bpe))), "counts")
    rollup = TokenRollup(spark, scratch_path(spark, "rollup"))
    estimates = counted.select("source", "lang", F.col("words").alias("n_tokens"))
    revised = revisions(counted.select("source", "lang", F.col("words").alias("old_tokens"), "n_tokens"), "word_bpe_49k")
    rollup.commit("0001-estimate", inserts(estimates, "word_bpe_49k"))
    rollup.commit("0002-revise", revised)
    rollup.commit("0003-words", inserts(estimates, "words-1"))
    rollup.commit("0002-revise", revised)
    rollup.compact()
    rollup.commit("0004-withdraw", deletes(estimates.filter(F.col("source") == "src1"), "words-1"))
    return rollup.totals()


def tokenizer_path() -> str:
    from tufilter import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op8_transducer_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tufilter.llm.bpe import build_lexicon, decode, encode, frequent_words, load_word_bpe

    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    bpe = load_word_bpe(tokenizer_path())
    ids = encode(docs, bpe, build_lexicon(bpe, frequent_words(docs, bpe))).drop("text")
    return decode(ids, bpe).select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), " "), 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op9_suffix_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tufilter.llm.decontaminate import contamination_report

    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    report = contamination_report(docs, read_table(spark, sf_dir, "benchmark"), window=10)
    return report.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


def op10_cross_parsing_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tufilter.llm.langid import fit_languages, identify, is_held_out

    docs = read_table(spark, sf_dir, "documents")
    model = fit_languages(docs)
    return identify(docs.select("doc_id", "text"), model).select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))


def llm_queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_region_html": op1_region_html,
        "op2_compression_quality": op2_compression_quality,
        "op3_string_kernel_toxicity": op3_string_kernel_toxicity,
        "op4_balanced_postings": op4_balanced_postings,
        "op5_covering_simhash": op5_covering_simhash,
        "op6_content_addressed_warc": op6_content_addressed_warc,
        "op7_delta_token_rollups": op7_delta_token_rollups,
        "op8_transducer_bpe": op8_transducer_bpe,
        "op9_suffix_decontamination": op9_suffix_decontamination,
        "op10_cross_parsing_language": op10_cross_parsing_language,
    }


_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"

OP9_SQL = f"""
WITH item AS (
  SELECT CAST(item_id AS VARCHAR) AS item_id, {_WORDS} AS w FROM benchmark
), need AS (
  SELECT item_id, w, least(10, len(w)) AS k FROM item WHERE len(w) > 0
), win AS (
  SELECT DISTINCT item_id, k, array_to_string(w[i : i + k - 1], ' ') AS g
  FROM (SELECT item_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM need)
), doc AS (
  SELECT doc_id, {_WORDS} AS w FROM documents
), ks AS (
  SELECT DISTINCT k FROM win
), gram AS (
  SELECT doc_id, k, i, array_to_string(w[i : i + k - 1], ' ') AS g
  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM doc, ks)
), hit AS (
  SELECT doc_id, gram.k, i, item_id FROM gram JOIN win ON gram.g = win.g AND gram.k = win.k
), words_hit AS (
  SELECT doc_id, count(DISTINCT p) AS n_hit
  FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM (SELECT DISTINCT doc_id, k, i FROM hit)) GROUP BY doc_id
), items AS (
  SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids
  FROM (SELECT DISTINCT doc_id, item_id FROM hit) GROUP BY doc_id
)
SELECT doc.doc_id, CAST(len(doc.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
       CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM doc LEFT JOIN words_hit USING (doc_id) LEFT JOIN items USING (doc_id)
"""


OP6_SQL = """
WITH p AS (
  SELECT page_id, encode(coalesce(html, '')) AS payload FROM pages
), d AS (
  SELECT page_id, octet_length(payload) AS payload_bytes, sha1(payload) AS h, sha256(payload) AS strong FROM p
), o AS (
  SELECT *, max(page_id) OVER (PARTITION BY strong) AS owner FROM d
), n AS (
  SELECT *, list_transform(range(0, 8), lambda i: CAST('0x' || substr(h, CAST(1 + 5 * i AS INT), 5) AS BIGINT)) AS parts FROM o
)
SELECT page_id, CAST(payload_bytes AS BIGINT) AS payload_bytes,
       array_to_string(list_transform(parts, lambda v: array_to_string(list_transform([15, 10, 5, 0],
         lambda s: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(1 + ((v >> s) & 31) AS INT), 1)), '')), '') AS payload_digest,
       CASE WHEN page_id = owner THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id = owner THEN NULL ELSE owner END AS refers_to
FROM n
"""


def llm_oracle_sql() -> dict[str, str]:
    return {
        "op6_content_addressed_warc": OP6_SQL,
        "op9_suffix_decontamination": OP9_SQL,
    }
