"""Archive, rollups and nearest neighbours: exact round trips, replays, brute force, odd input."""

import base64
import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from tufilter.llm import ann, warc
from tufilter.llm.rollups import TokenRollup, deletes, inserts, revisions

SF = "/root/testdata/sf0.01"

PAGES = [
    (1, "http://a/1", "<p>same</p>"), (5, "http://a/5", "<p>same</p>"), (3, None, "<p>same</p>"), (2, "http://a/2\r\nX: y", None), (7, "http://a/7", ""), (8, "http://a/8", "ünï\r\n\r\nWARC/1.1"),
    (9, "http://a/9", "twice"), (9, "http://a/9", "twice"), (4, "http://a/4", "twice"), (None, "http://a/n", "no id"), (None, "http://a/n", "twice"),
]


@pytest.fixture(scope="module")
def pages(spark):
    return spark.createDataFrame([(*p, "k") for p in PAGES], "page_id bigint, url string, html string, digest string")


def test_archive_facts(spark, pages):
    got = sorted(((r.record_id, r.record_type, r.refers_to, r.payload_bytes, r.payload_digest) for r in warc.read_records(warc.write_archive(pages)).collect()), key=str)
    owner = {}
    for i, _, h in PAGES:
        if i is not None:
            owner[h or ""] = max(owner.get(h or "", -1), i)
    want = []
    for i, _, h in PAGES:
        raw = (h or "").encode()
        top = owner.get(h or "")
        first = i == top
        want.append((i, "response" if first else "revisit", None if first else top, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode()))
    assert got == sorted(want, key=str)


def test_small_payloads_are_all_responses(spark, pages):
    records = warc.read_records(warc.write_archive(pages, min_bytes=6)).collect()
    assert {r.record_type for r in records if r.payload_bytes < 6} == {"response"}
    assert {r.record_id: r.record_type for r in records if r.payload_bytes == 11} == {1: "revisit", 3: "revisit", 5: "response"}


def test_payloads_are_stored_once_and_verified(spark, pages, tmp_path):
    archive = warc.write_archive(pages, path=f"file://{tmp_path}/archive")
    stored = archive.payloads().collect()
    assert len(stored) == len({r.digest for r in stored}) == len({h or "" for _, _, h in PAGES})
    assert all(hashlib.sha256(r.payload).hexdigest() == r.digest for r in stored)
    broken = spark.createDataFrame([("0" * 64, bytearray(b"x"))], "digest string, payload binary")
    broken.write.mode("append").parquet(f"file://{tmp_path}/archive/payloads")
    with pytest.raises(Exception, match="does not match"):
        archive.payloads().collect()


def test_records_round_trip_through_files(spark, pages, tmp_path):
    archive = warc.write_archive(pages)
    full = {bytes(r.record) for r in warc.reconstruct(archive).collect()}
    warc.write_warc_files(archive, f"file://{tmp_path}/files")
    back = warc.read_warc_files(spark, f"file://{tmp_path}/files").collect()
    assert len(back) == len(PAGES)
    assert {r.record_header.encode() + bytes(r.block) for r in back} == full
    for r in back:
        if "WARC-Type: response" in r.record_header:
            payload = bytes(r.block).split(b"\r\n\r\n", 1)[1]
            assert base64.b32encode(hashlib.sha1(payload).digest()).decode() in r.record_header
    assert warc.read_records(warc.write_archive(pages.limit(0))).count() == 0


def counts(df):
    return {(r.source, r.lang, r.tokenizer): (r.n_docs, r.n_tokens) for r in df.collect()}


def test_rollup_is_additive_and_idempotent(spark, tmp_path):
    docs = spark.createDataFrame([("a", "en", 5), ("a", "en", 7), ("b", None, 3), (None, "de", None)], "source string, lang string, n_tokens bigint")
    rollup = TokenRollup(spark, f"file://{tmp_path}/r")
    assert counts(rollup.totals()) == {}
    assert rollup.commit("1", inserts(docs, "v1"))
    first = counts(rollup.totals())
    assert first == {("a", "en", "v1"): (2, 12), ("b", None, "v1"): (1, 3), (None, "de", "v1"): (1, 0)}
    assert not rollup.commit("1", inserts(docs, "v1")) and counts(rollup.totals()) == first
    changed = spark.createDataFrame([("a", "en", 5, 50)], "source string, lang string, old_tokens bigint, n_tokens bigint")
    rollup.commit("2", revisions(changed, "v1"))
    rollup.compact()
    rollup.commit("3", deletes(docs.filter("source = 'b'"), "v1"))
    rollup.commit("4", inserts(docs.limit(0), "v1"))
    assert not rollup.commit("2", revisions(changed, "v1"))
    assert counts(rollup.totals()) == {("a", "en", "v1"): (2, 57), (None, "de", "v1"): (1, 0)}
    rollup.compact()
    assert counts(rollup.totals()) == {("a", "en", "v1"): (2, 57), (None, "de", "v1"): (1, 0)}


def test_neighbours_on_odd_vectors(spark):
    rng = np.random.default_rng(1)
    rows = [(i, [float(v) for v in rng.normal(size=6)], 1) for i in range(60)]
    rows += [(100, None, 1), (101, [0.0] * 6, 1), (102, [float("nan")] * 6, 1), (103, [None] + [1.0] * 5, 1), (104, [1.0] * 5, 1), (105, [float("inf")] + [0.0] * 5, 1), (None, [1.0] * 6, 1)]
    rows += [(200 + i, rows[0][1], 1) for i in range(30)] + [(200, rows[0][1], 1)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, rank int")
    query = F.col("vec_id") % 100 == 0
    got = [tuple(r) for r in ann.search(df, query, config=ann.PostingConfig(piece_rows=7, block_queries=1)).collect()]
    clean = df.dropDuplicates(["vec_id"])
    want = ann.exact_search(clean, query)
    assert sorted(got) == sorted(want)
    assert {q for q, *_ in got} == {0, 200}
    few = ann.search(df.filter("vec_id < 4"), query).collect()
    assert [r.rank for r in sorted(few, key=lambda r: r.rank)] == [1, 2, 3]
    assert ann.search(df.limit(0), query).count() == 0
    assert ann.search(df.filter("vec_id = 101"), query).count() == 0


def test_recall_on_given_vectors(spark):
    vectors = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    query = F.col("vec_id") % 100 == 0
    config = ann.PostingConfig(list_rows=100)
    got = {(r.query_id, r.vec_id) for r in ann.search(vectors, query, config=config).collect()}
    want = {(q, v) for q, _, v, _ in ann.exact_search(vectors, query)}
    assert len(got & want) >= 0.9 * len(want)


def test_graph_search_finds_what_a_scan_finds():
    rng = np.random.default_rng(3)
    centre = rng.normal(size=(300, 16))
    graph = ann.CentroidGraph(centre, 12)
    x = rng.normal(size=(50, 16))
    full = ann.distances(x, centre)
    found = graph.search(x, 0.1)
    near = full <= full.min(axis=1)[:, None] * 1.1
    assert np.isfinite(found[near]).mean() > 0.97
    assert np.allclose(found[np.isfinite(found)], full[np.isfinite(found)])


def test_centroids_are_balanced():
    rng = np.random.default_rng(5)
    x = np.concatenate([rng.normal(size=(900, 8)) * 0.2, rng.normal(size=(100, 8)) + 4, np.ones((500, 8))])
    centre = ann.balanced_centroids(x, 10, 15)
    assert len(centre) == 10 and np.isfinite(centre).all()
    assert len(ann.balanced_centroids(np.ones((50, 4)), 10, 5)) == 1
