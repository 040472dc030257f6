"""Approximate nearest neighbours by balanced posting lists.

Centroids are fitted on a bounded sample by k-means with a size penalty, so that lists come out even. A
vector is posted to its nearest centroid and, near a boundary, to others hardly farther away, skipping a
centroid that lies closer to one already chosen than to the vector. Centroids are kept in memory as a
neighbour graph, walked best-first from a few entry points. A query opens the lists whose distance is
within a ratio of the best one's, but never fewer than a least number, and more until these hold enough
vectors. A query that is still short of neighbours goes through every list. Every vector is posted; only
centroids come from the sample.

All vectors are scaled to length one, so that the squared distance is 2 - 2 * cosine. Reported scores are cosines
of the original vectors in double precision.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import store, unit_hash

K = 5
LEAST = 16


@dataclass
class CentroidGraph:
    centroids: np.ndarray  # (c, d), length one
    near: np.ndarray  # (c, degree)
    entries: np.ndarray

    @classmethod
    def build(cls, centroids: np.ndarray, degree: int = 24, entries: int = 8) -> CentroidGraph:
        alike = centroids @ centroids.T
        np.fill_diagonal(alike, -np.inf)
        degree = max(1, min(degree, len(centroids) - 1))
        near = np.argsort(-alike, 1, kind="stable")[:, :degree]
        # A ring besides, so that groups of centroids far from all others can be walked to.
        near = np.column_stack([near, np.roll(np.arange(len(centroids)), 1), np.roll(np.arange(len(centroids)), -1)])
        return cls(centroids, near, np.linspace(0, len(centroids) - 1, min(entries, len(centroids))).astype(int))

    def search(self, query: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        """Up to ``width`` centroids near ``query`` and their squared distances, nearest first; best-first walk."""
        import heapq

        seen = set(self.entries.tolist())
        first = [(float(2 - 2 * (self.centroids[i] @ query)), int(i)) for i in self.entries]
        heap, best = list(first), sorted((-d, i) for d, i in first)
        heapq.heapify(heap)
        heapq.heapify(best)
        while heap:
            d, i = heapq.heappop(heap)
            if len(best) >= width and d > -best[0][0]:
                break
            fresh = [j for j in dict.fromkeys(self.near[i].tolist()) if j not in seen]
            if not fresh:
                continue
            seen.update(fresh)
            for dj, j in zip((2 - 2 * (self.centroids[fresh] @ query)).tolist(), fresh):
                if len(best) < width or dj < -best[0][0]:
                    heapq.heappush(heap, (dj, j))
                    heapq.heappush(best, (-dj, j))
                    if len(best) > width:
                        heapq.heappop(best)
        found = sorted((-d, i) for d, i in best)
        return np.array([i for _, i in found]), np.array([d for d, _ in found])


def balanced_centroids(sample: np.ndarray, count: int, rounds: int = 12, seed: int = 5) -> np.ndarray:
    """k-means on the sphere; a list over its even share is made to look farther away, in proportion to the excess."""
    rng = np.random.default_rng(seed)
    count = max(1, min(count, len(sample)))
    centres = sample[rng.choice(len(sample), count, replace=False)].copy()
    penalty = np.zeros(count)
    for _ in range(rounds):
        mine = (sample @ centres.T - penalty).argmax(1)
        sizes = np.bincount(mine, minlength=count)
        penalty = np.clip(penalty + 0.02 * (sizes * count / len(sample) - 1), 0, 0.2)
        sums = np.zeros_like(centres)
        np.add.at(sums, mine, sample)
        empty = sizes == 0
        sums[empty] = sample[rng.choice(len(sample), int(empty.sum()))]
        centres = sums / np.maximum(1e-12, np.linalg.norm(sums, axis=1, keepdims=True))
    return centres


def usable(embeddings: DataFrame) -> DataFrame:
    """(vec_id, v) in double precision without null ids and vectors that are null, zero, or hold null or non-finite parts."""
    v = F.col("embedding").cast("array<double>")
    bad = F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    return embeddings.select("vec_id", v.alias("v")).where(
        F.col("vec_id").isNotNull() & F.col("v").isNotNull() & ~bad & F.exists("v", lambda x: x != 0)
    )


def fit(vectors: DataFrame, most_sample: int = 20_000, list_size: int = 120, most_lists: int = 4_096) -> CentroidGraph | None:
    """Centroids of the vectors of the most frequent length; of equally frequent ones the least."""
    lengths = vectors.groupBy(F.size("v").alias("size")).count().orderBy(F.desc("count"), "size").limit(1).collect()
    if not lengths:
        return None
    size, n = lengths[0]
    vectors = vectors.where(F.size("v") == size)
    rows = vectors.where(unit_hash("vec_id") < min(1.0, most_sample / n)).orderBy("vec_id").select("v").collect() or vectors.orderBy("vec_id").limit(1).select("v").collect()
    sample = np.array([r[0] for r in rows], np.float64)
    sample /= np.linalg.norm(sample, axis=1, keepdims=True)
    return CentroidGraph.build(balanced_centroids(sample, max(1, min(most_lists, n // list_size, len(sample) // 4))))


def _unit(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    x = flat.reshape(len(column), -1)
    top = np.abs(x).max(1, keepdims=True)
    x = x / top
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def post(vectors: DataFrame, graph: CentroidGraph, replicas: int = 4, slack: float = 1.15) -> DataFrame:
    """(list, first, vec_id, v): each vector in its nearest list (``first``) and up to ``replicas`` - 1 more across boundaries."""

    def run(batches):
        centres = graph.centroids
        between = 2 - 2 * centres @ centres.T
        for batch in batches:
            for a in range(0, batch.num_rows, 1024):
                part = batch.slice(a, 1024)
                x = _unit(part.column(1))
                far = 2 - 2 * (x @ centres.T)
                order = np.argsort(far, 1, kind="stable")[:, : 4 * replicas]
                rows, lists, first = [], [], []
                for i, near in enumerate(order):
                    chosen = [near[0]]
                    for c in near[1:]:
                        if len(chosen) >= replicas or far[i, c] > slack * far[i, near[0]]:
                            break
                        if all(between[c, d] > 0.5 * far[i, c] for d in chosen):
                            chosen.append(c)
                    rows += [i] * len(chosen)
                    lists += [int(c) for c in chosen]
                    first += [True] + [False] * (len(chosen) - 1)
                yield pa.RecordBatch.from_arrays([pa.array(lists, pa.int32()), pa.array(first), part.column(0).take(pa.array(rows)), part.column(1).take(pa.array(rows))], names=["list", "first", "vec_id", "v"])

    kind = vectors.schema["vec_id"].dataType.simpleString()
    return vectors.mapInArrow(run, f"list int, first boolean, vec_id {kind}, v array<double>")


def open_lists(queries: DataFrame, graph: CentroidGraph, width: int, ratio: float, own: np.ndarray, enough: int, least: int = LEAST) -> DataFrame:
    """(list, vec_id, v) for each list a query opens: at most ``width``, none farther than ``ratio`` times the nearest.

    The nearest ``least`` lists are opened whatever their distance, and so are those after them until the
    vectors that have these as their first list (``own`` by list) come to ``enough``.
    """

    def run(batches):
        for batch in batches:
            x = _unit(batch.column(1))
            rows, lists = [], []
            for i, q in enumerate(x):
                found, far = graph.search(q, width)
                filled = int(np.searchsorted(np.cumsum(own[found]), enough)) + 1
                found = found[: max(int((far <= ratio * max(far[0], 1e-9)).sum()), least, filled)]
                rows += [i] * len(found)
                lists += [int(c) for c in found]
            yield pa.RecordBatch.from_arrays([pa.array(lists, pa.int32()), batch.column(0).take(pa.array(rows, pa.int64())), batch.column(1).take(pa.array(rows, pa.int64()))], names=["list", "vec_id", "v"])

    kind = queries.schema["vec_id"].dataType.simpleString()
    return queries.mapInArrow(run, f"list int, vec_id {kind}, v array<double>")


def _cosines(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Summed the same way for every row, so that equal vectors get equal cosines."""
    return (x * q).sum(1) / (np.sqrt((x * x).sum(1)) * np.sqrt((q * q).sum()))


def search(embeddings: DataFrame, k: int = K, every: int = 50, share: float = 0.75, ratio: float = 1.6, part_rows: int = 4_000) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` nearest found for each row whose id is divisible by ``every``.

    Nearest first by cosine, ties to the smaller id; a query is not its own candidate; fewer rows where there
    are fewer candidates. At most ``share`` of the lists (but at least 16, and all of them for a query short of
    ``k`` neighbours) are opened. Vectors of other lengths than the most frequent one take no part. Rows that repeat an id are compared as they stand, and the best of them counts. A list of more than
    ``part_rows`` vectors is searched in parts of about that size.
    """
    vectors = store(usable(embeddings), "ann-vectors")
    schema = "query_id long, vec_id long, score double"
    graph = fit(vectors)
    if graph is None:
        return embeddings.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    size = len(graph.centroids[0])
    vectors = vectors.where(F.size("v") == size)
    posted = store(post(vectors, graph), "ann-lists")
    counted = posted.groupBy("list").agg(F.count(F.lit(1)).alias("n"), F.count_if("first").alias("own")).collect()  # one row a list
    own = np.zeros(len(graph.centroids), np.int64)
    for r in counted:
        own[r["list"]] = r.own
    parts = embeddings.sparkSession.createDataFrame([(r["list"], -(-r.n // part_rows)) for r in counted], "list int, parts int")
    queries = vectors.where(F.col("vec_id") % every == 0)
    p = posted.join(F.broadcast(parts), "list").select("list", F.pmod(F.xxhash64("vec_id"), F.col("parts")).cast("int").alias("part"), "vec_id", "v")

    def local(_, queries: pa.Table, points: pa.Table) -> pa.Table:
        out: list[tuple[int, int, float]] = []
        if queries.num_rows and points.num_rows:
            x = points.column("v").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(points.num_rows, -1)
            ids = points.column("vec_id").to_numpy()
            different, which = np.unique(ids, return_inverse=True)
            unit = x / np.sqrt((x * x).sum(1))[:, None]
            qs = queries.column("v").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(queries.num_rows, -1)
            for name, v in zip(queries.column("vec_id").to_pylist(), qs):
                rough = unit @ (v / np.sqrt((v * v).sum()))
                rough[ids == name] = -np.inf
                best = rough
                if len(different) < len(ids):  # rows that repeat an id count once
                    best = np.full(len(different), -np.inf)
                    np.maximum.at(best, which, rough)
                have = np.isfinite(best).sum()
                if not have:
                    continue
                floor = np.partition(best, -min(k, have))[-min(k, have)] - 1e-9
                at = np.flatnonzero(rough >= floor)
                exact = _cosines(v, x[at])
                taken: dict[int, float] = {}
                for j in np.lexsort((ids[at], -exact)):
                    taken.setdefault(int(ids[at][j]), float(exact[j]))
                    if len(taken) == k:
                        break
                out += [(name, i, c) for i, c in taken.items()]
        columns = list(zip(*out)) or [[], [], []]
        return pa.table({"query_id": pa.array(columns[0], pa.int64()), "vec_id": pa.array(columns[1], pa.int64()), "score": pa.array(columns[2], pa.float64())})

    def through(opened: DataFrame) -> DataFrame:
        q = opened.join(F.broadcast(parts), "list").select("list", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "vec_id", "v")
        found = q.groupBy("list", "part").cogroup(p.groupBy("list", "part")).applyInArrow(local, schema)
        best = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
        rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
        return best.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")

    near = store(through(open_lists(queries, graph, max(LEAST, int(share * len(graph.centroids))), ratio, own, k + 1)), "ann-near")
    full = near.where(F.col("rank") == k).select(F.col("query_id").alias("vec_id"))
    short = store(queries.join(full, "vec_id", "left_anti"), "ann-short")
    if not short.limit(1).count():
        return near
    every_list = through(short.crossJoin(F.broadcast(parts.select("list"))).select("list", "vec_id", "v"))
    return near.join(full.withColumnRenamed("vec_id", "query_id"), "query_id", "left_semi").unionByName(every_list)


def op6_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
