"""Approximate nearest neighbours with balanced posting lists.

Centroids come from a size-penalised k-means on a bounded hash sample. Every vector joins the posting list of its nearest
centroid and, near a border, up to ``copies`` lists whose centroids are hardly farther. A graph over the centroids,
each linked to its closest ones, is held in memory and searched from a few entries outwards. A query visits the lists
whose centroids are within a ratio of its nearest centroid's distance (a query nearer than is typical counts as typical)
and further ones until they hold enough vectors; there is no fixed number of lists. Inside lists distances are exact, in
double precision on the original vectors, so the only error is a neighbour in no visited list. Queries that still have
fewer than k are answered by a scan of all vectors.

Scale: centroids are bounded by ``max_centroids`` (and the broadcast by the shared size limit); when that bound makes
lists long, and for lists that are long because very many vectors are equal, lists are cut into pieces of about
``piece_rows`` vectors by a hash, and the queries of a list into blocks, so a group in memory is bounded. A group gives
at most ``k`` rows per query. Vectors are shuffled once per copy.

Nulls and edge cases: vectors that are null, zero, of another length than most, or that hold null or non-finite numbers
take no part, nor do rows with a null id; a query never finds its own id; rows that repeat an id are one candidate with
its smallest distance; equal distances go to the smaller id; fewer candidates than k give all; an empty table gives an
empty result; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tufilter.llm.common import checked_broadcast, materialize


@dataclass(frozen=True)
class PostingConfig:
    list_rows: int = 500  #: vectors per list aimed at
    max_centroids: int = 4096
    sample_rows: int = 65_536  #: vectors drawn for the k-means, at most
    rounds: int = 10
    links: int = 16  #: closest centroids linked to each centroid
    copies: int = 4  #: lists a vector can join
    border: float = 0.05  #: joins lists with centroids up to this much farther than the nearest
    visit: float = 0.15  #: a query visits lists with centroids up to this much farther than the nearest
    piece_rows: int = 1024
    block_queries: int = 512


def usable(vectors: DataFrame, vec_id: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(vec_id, vector) of the vectors that take part."""
    x = F.col(vector)
    fine = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists(x, lambda v: v != 0)
    kept = vectors.filter(F.col(vec_id).isNotNull() & x.isNotNull() & fine).select(F.col(vec_id).cast("long").alias("vec_id"), x.cast("array<double>").alias("vector"))
    sizes = kept.groupBy(F.size("vector").alias("size")).count().orderBy(F.desc("count"), "size").limit(1).collect()
    return kept.filter(F.size("vector") == sizes[0]["size"]) if sizes else kept


def distances(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Euclidean distances of all rows of x to all rows of y (fast form, for choosing)."""
    return np.sqrt(np.maximum((x * x).sum(1)[:, None] + (y * y).sum(1)[None, :] - 2.0 * (x @ y.T), 0.0))


def balanced_centroids(sample: np.ndarray, k: int, rounds: int) -> np.ndarray:
    """k-means in which a full cluster looks farther away, so that lists come out even."""
    points = np.unique(sample, axis=0)
    k = min(k, len(points))
    rng = np.random.default_rng(17)
    centre = points[rng.choice(len(points), k, replace=False)].copy()
    spread = float(np.median((points - points.mean(axis=0)) ** 2) * points.shape[1]) or 1.0
    load = np.ones(k)
    for _ in range(rounds):
        nearest = np.empty(len(points), dtype=np.int64)
        for at in range(0, len(points), 2048):
            nearest[at : at + 2048] = (distances(points[at : at + 2048], centre) ** 2 + 0.2 * spread * (load - 1.0)).argmin(axis=1)
        count = np.bincount(nearest, minlength=k)
        order = np.argsort(nearest, kind="stable")
        full = np.flatnonzero(count)
        sums = np.add.reduceat(points[order], (np.cumsum(count) - count)[full], axis=0)
        centre[full] = sums / count[full][:, None]
        empty = np.flatnonzero(count == 0)
        centre[empty] = points[rng.choice(len(points), len(empty))]
        load = 0.5 * load + 0.5 * count * k / len(points)
    return centre


class CentroidGraph:
    """Centroids linked to their closest ones; searches run outwards from a few entries, many vectors at once."""

    def __init__(self, centre: np.ndarray, links: int, typical: float = 0.0):
        self.centre = centre
        self.typical = typical  # distance of a vector to its nearest centroid
        k = len(centre)
        near = np.empty((k, min(links, max(k - 1, 0)) + 1), dtype=np.int64)
        for at in range(0, k, 1024):
            near[at : at + 1024] = np.argsort(distances(centre[at : at + 1024], centre), axis=1, kind="stable")[:, : near.shape[1]]
        lists: list[set[int]] = [set(row.tolist()) for row in near]
        for i, row in enumerate(near.tolist()):
            for j in row:
                lists[j].add(i)  # links go both ways
            lists[i].add((i + 1) % k)  # a ring keeps the graph connected
        width = max(map(len, lists), default=1)
        self.links = np.array([sorted(row) + [i] * (width - len(row)) for i, row in enumerate(lists)], dtype=np.int64).reshape(k, width)
        self.entries = np.unique(np.linspace(0, max(k - 1, 0), num=min(k, max(4, int(np.sqrt(k))))).astype(np.int64))

    def search(self, x: np.ndarray, ratio: float, beam: int = 12) -> np.ndarray:
        """Distances to the centroids met (infinite for the others); all within the ratio that the graph leads to."""
        n, k = len(x), len(self.centre)
        dist = np.full((n, k), np.inf)
        dist[:, self.entries] = distances(x, self.centre[self.entries])
        expanded = np.zeros((n, k), dtype=bool)
        live = np.arange(n)
        while len(live):
            part = dist[live]
            bound = np.maximum(part.min(axis=1) * (1.0 + ratio), np.partition(part, min(beam, k) - 1, axis=1)[:, min(beam, k) - 1])
            front = (part <= bound[:, None]) & ~expanded[live] & np.isfinite(part)
            row, node = np.nonzero(front)
            if not len(row):
                break
            expanded[live[row], node] = True
            to = self.links[node]
            r = np.repeat(live[row], to.shape[1])
            c = to.ravel()
            new = ~np.isfinite(dist[r, c])
            pair = np.unique(r[new] * k + c[new])
            r, c = pair // k, pair % k
            for at in range(0, len(r), 65_536):
                a, b = r[at : at + 65_536], c[at : at + 65_536]
                dist[a, b] = np.sqrt(((x[a] - self.centre[b]) ** 2).sum(axis=1))
            live = np.unique(live[row])
        return dist


def _matrix(column: pa.Array, width: int) -> np.ndarray:
    return np.asarray(column.flatten(), dtype=np.float64).reshape(-1, width)


def fit_graph(vectors: DataFrame, config: PostingConfig) -> CentroidGraph | None:
    """Centroid graph from a bounded hash sample of usable vectors; None for an empty table."""
    n = vectors.count()
    if not n:
        return None
    k = int(min(config.max_centroids, max(1, round(n / config.list_rows))))
    want = min(config.sample_rows, max(64 * k, 4096))
    draw = F.pmod(F.xxhash64("vec_id", F.lit(29)), F.lit(1 << 31)) < F.lit(min(1 << 31, int((1 << 31) * want / n) + 1))
    rows = vectors.filter(draw).select("vec_id", "vector").collect()
    if not rows:  # a tiny table can miss the draw
        rows = vectors.select("vec_id", "vector").limit(1).collect()
    sample = np.array([r.vector for r in sorted(rows, key=lambda r: r.vec_id)], dtype=np.float64)
    centre = balanced_centroids(sample, k, config.rounds)
    nearest = np.concatenate([distances(sample[at : at + 2048], centre).min(axis=1) for at in range(0, len(sample), 2048)])
    return CentroidGraph(centre, config.links, float(np.median(nearest)))


def _to_lists(vectors: DataFrame, graph: CentroidGraph, ratio: float, copies: int | None, config: PostingConfig, sizes: np.ndarray | None = None, least: int = 0) -> DataFrame:
    """(vec_id, vector, list) for each list within the ratio, at most ``copies`` nearest ones if that is given.

    With ``sizes`` of the lists, the nearest ones are taken until they hold ``least`` rows, whatever the ratio.
    """
    shared = checked_broadcast(vectors.sparkSession, graph, graph.centre.nbytes + graph.links.nbytes, "the centroid graph")

    def run(batches):
        g = shared.value
        width = g.centre.shape[1]
        for batch in batches:
            for at in range(0, len(batch), 512):
                part = batch.slice(at, 512)
                dist = g.search(_matrix(part.column(1), width), ratio)
                lowest = dist.min(axis=1)
                if sizes is not None:
                    lowest = np.maximum(lowest, g.typical)
                near = dist <= lowest[:, None] * (1.0 + ratio)
                if sizes is not None:
                    order = np.argsort(dist, axis=1, kind="stable")
                    held = sizes[order]
                    more = np.zeros_like(near)
                    np.put_along_axis(more, order, np.cumsum(held, axis=1) - held < least, axis=1)
                    near |= more & np.isfinite(dist)
                if copies is not None:
                    order = np.argsort(dist, axis=1, kind="stable")
                    rank = np.empty_like(order)
                    np.put_along_axis(rank, order, np.arange(dist.shape[1])[None, :], axis=1)
                    near &= rank < copies
                row, lists = np.nonzero(near)
                taken = part.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([taken.column(0), taken.column(1), pa.array(lists.astype(np.int32))], ["vec_id", "vector", "list"])

    return vectors.select("vec_id", "vector").mapInArrow(run, "vec_id bigint, vector array<double>, list int")


def _best(queries: pa.Table, vectors: pa.Table, k: int) -> pa.Table:
    """The k nearest vectors of a piece for each query of a block, ties to the smaller id."""
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])
    if not queries.num_rows or not vectors.num_rows:
        return schema.empty_table()
    q_id, v_id = np.asarray(queries["query_id"].combine_chunks()), np.asarray(vectors["vec_id"].combine_chunks())
    width = len(queries["vector"][0])
    q, v = _matrix(queries["vector"].combine_chunks(), width), _matrix(vectors["vector"].combine_chunks(), width)
    out_q, out_v, out_s = [], [], []
    rough = distances(q, v)
    order = np.argsort(v_id, kind="stable")
    starts = np.flatnonzero(np.diff(v_id[order], prepend=v_id[order[0]] - 1))  # rows that repeat an id are one candidate
    for i in range(len(q)):
        d = np.where(v_id == q_id[i], np.inf, rough[i])
        each = d if len(starts) == len(d) else np.minimum.reduceat(d[order], starts)
        kth = np.partition(each, k - 1)[k - 1] if len(each) > k else np.inf
        near = np.flatnonzero((d <= kth * (1 + 1e-9) + 1e-6) & np.isfinite(d))
        exact = np.sqrt(((v[near] - q[i]) ** 2).sum(axis=1))
        top = np.lexsort((v_id[near], exact))
        if len(starts) < len(d):
            top = top[np.sort(np.unique(v_id[near][top], return_index=True)[1])]
        top = top[:k]
        out_q += [q_id[i]] * len(top)
        out_v += v_id[near][top].tolist()
        out_s += exact[top].tolist()
    return pa.table([pa.array(out_q, pa.int64()), pa.array(out_v, pa.int64()), pa.array(out_s, pa.float64())], schema=schema)


def _scan(vectors: DataFrame, queries: DataFrame, k: int, block: int = 4096) -> DataFrame | None:
    """(query_id, vec_id, score) of the nearest vectors among all; a pass for each block of queries. None for no queries."""
    n, out = queries.count(), None
    blocks = -(-n // block)
    for b in range(blocks):
        asked = queries.filter(F.pmod(F.xxhash64("vec_id", F.lit(5)), F.lit(blocks)) == b).withColumnRenamed("vec_id", "query_id").toArrow()
        shared = checked_broadcast(vectors.sparkSession, asked, asked.nbytes, "a block of queries")

        def run(batches, shared=shared):
            for batch in batches:
                for at in range(0, len(batch), 1024):
                    yield from _best(shared.value, pa.Table.from_batches([batch.slice(at, 1024)]), k).to_batches()

        part = vectors.select("vec_id", "vector").mapInArrow(run, "query_id bigint, vec_id bigint, score double")
        out = part if out is None else out.unionByName(part)
    return out


def search(vectors: DataFrame, is_query: Column, k: int = 10, vec_id: str = "vec_id", vector: str = "embedding", config: PostingConfig = PostingConfig()) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found for each row of ``vectors`` that ``is_query`` picks by id."""
    spark = vectors.sparkSession
    clean = usable(vectors, vec_id, vector)
    graph = fit_graph(clean, config)
    if graph is None:
        return spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    postings = materialize(_to_lists(clean, graph, config.border, config.copies, config), "postings")
    sizes = np.zeros(len(graph.centre), dtype=np.int64)
    for r in postings.groupBy("list").count().collect():  # at most max_centroids rows
        sizes[r["list"]] = r["count"]
    least = config.copies * (k + 1)  # a vector is in at most so many lists, so these rows are k others at least
    asked = materialize(_to_lists(clean.filter(is_query), graph, config.visit, None, config, sizes, least).withColumnRenamed("vec_id", "query_id"), "asked")

    # lists are bounded in number, their pieces and blocks in size
    cuts = (
        postings.groupBy("list").agg(F.count("*").alias("n"))
        .join(asked.groupBy("list").agg(F.count("*").alias("m")), "list")
        .select("list", F.ceil(F.col("n") / config.piece_rows).cast("int").alias("pieces"), F.ceil(F.col("m") / config.block_queries).cast("int").alias("blocks"))
    )
    cuts = F.broadcast(materialize(cuts, "cuts"))
    all_of = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    own = lambda c, of: F.pmod(F.xxhash64(c), F.col(of)).cast("int")
    left = postings.join(cuts, "list").select("list", own("vec_id", "pieces").alias("piece"), all_of("blocks").alias("block"), "vec_id", "vector")
    right = asked.join(cuts, "list").select("list", own("query_id", "blocks").alias("block"), all_of("pieces").alias("piece"), "query_id", "vector")
    keys = ["list", "piece", "block"]

    def nearest(q: pa.Table, v: pa.Table) -> pa.Table:
        return _best(q, v, k)

    found = right.groupBy(*keys).cogroup(left.groupBy(*keys)).applyInArrow(nearest, "query_id bigint, vec_id bigint, score double")
    once = materialize(found.groupBy("query_id", "vec_id").agg(F.min("score").alias("score")), "found")
    full = once.groupBy("query_id").count().filter(F.col("count") >= k).select(F.col("query_id").alias("vec_id"))
    short = materialize(clean.filter(is_query).join(full, "vec_id", "left_anti"), "short")
    scanned = _scan(clean, short, k)
    if scanned is not None:
        once = once.unionByName(scanned).groupBy("query_id", "vec_id").agg(F.min("score").alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    return once.withColumn("rank", rank.cast("int")).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def exact_search(vectors: DataFrame, is_query: Column, k: int = 10, vec_id: str = "vec_id", vector: str = "embedding", block: int = 2000) -> list[tuple[int, int, int, float]]:
    """Brute force on the driver, for measuring recall on small tables."""
    rows = sorted((r.vec_id, r.vector) for r in usable(vectors, vec_id, vector).collect())
    asked = {r[0] for r in usable(vectors, vec_id, vector).filter(is_query).select("vec_id").collect()}
    ids = np.array([r[0] for r in rows])
    x = np.array([r[1] for r in rows], dtype=np.float64)
    out = []
    for i, own in enumerate(ids.tolist()):
        if own in asked:
            d = np.sqrt(((x - x[i]) ** 2).sum(axis=1))
            order = [j for j in np.lexsort((ids, d)).tolist() if ids[j] != own][:k]
            out += [(own, n + 1, int(ids[j]), float(d[j])) for n, j in enumerate(order)]
    return out
