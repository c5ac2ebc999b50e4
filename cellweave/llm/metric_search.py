"""Exact top-k by inner product over metric trees: paged nodes, covering radii, distances to parents, best-first search."""

from __future__ import annotations

import heapq
import pickle

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.llm.common import settle

PAGE = 64  # entries of a node
SHARD = 8192  # vectors of a tree, about
BLOCK = 512  # queries searched together
ROUNDING = 1e-13  # of the squared norms that a squared distance is made of: far above what float64 loses over some thousand dimensions
WHOLE = 2.0**53  # whole numbers below it are exact in float64


def distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Euclidean, between the rows of a and b: near enough to deal points out, but not for bounds."""
    sq = (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2.0 * (a @ b.T)
    return np.sqrt(np.maximum(sq, 0.0))


def to_one(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Euclidean, between the rows of a and the point b, from their differences."""
    return np.sqrt(((a - b) ** 2).sum(1))


class MTree:
    """A page is (points, distances to the page's own routing point, covering radii, children, rows): the first two of each entry; inner
    pages have radii and children, leaves have rows.

    Built in bulk: a page's points are dealt to the nearest of up to PAGE routing points, far apart from each other, page by page."""

    def __init__(self, points: np.ndarray, page: int = PAGE, seed: int = 0):
        self.page, self.rng = page, np.random.default_rng(seed)
        self.all, self.center = points, points.mean(0)
        self.scale = float((points * points).sum(1).max())
        self.root = self._build(np.arange(len(points)), self.center)

    def stored(self) -> bytes:
        return pickle.dumps((self.center, self.scale, self.root), protocol=5)

    @classmethod
    def read(cls, data: bytes) -> MTree:
        tree = cls.__new__(cls)
        tree.center, tree.scale, tree.root = pickle.loads(data)
        return tree

    def _build(self, rows: np.ndarray, parent: np.ndarray) -> tuple:
        pts = self.all[rows]
        if len(rows) <= self.page:
            return pts, to_one(pts, parent), None, None, rows
        n = min(self.page, -(-len(rows) // self.page) * 2)
        routing = pts[self.rng.choice(len(rows), n, replace=False)]
        nearest = distances(pts, routing).argmin(1)
        if len(np.unique(nearest)) == 1:  # equal points: cut anywhere
            nearest = np.arange(len(rows)) * n // len(rows)
        kept = [k for k in range(n) if (nearest == k).any()]
        children = [self._build(rows[nearest == k], routing[k]) for k in kept]
        routing = routing[kept]
        radius = np.array([to_one(pts[nearest == k], routing[i]).max() for i, k in enumerate(kept)])
        return routing, to_one(routing, parent), radius, children, None

    def search(self, query: np.ndarray, k: int, score):
        """The k rows that `score` puts first, found best-first; counts = distances that were computed and that bounds saved.

        score(rows) gives (key, row) for the rows that may answer; keys begin with the distance and order ties. Bounds are
        loosened by four times what rounding can add to a distance, the root of what it adds to a squared one.
        """
        slack = 4.0 * np.sqrt(ROUNDING * (self.scale + float(query @ query)))
        best: list[tuple] = []  # the worst of the k on top
        done = saved = 0
        heap = [(0.0, 0, self.root, float(np.linalg.norm(query - self.center)))]
        count = 1
        while heap:
            bound, _, node, to_routing = heapq.heappop(heap)
            limit = -best[0][0][0] + slack if len(best) >= k else np.inf
            if bound > limit:
                break
            # By the triangle inequality, from stored distances alone:
            points, to_parent, radius, children, rows = node
            low = np.abs(to_routing - to_parent) - (radius if children else 0.0)
            near = np.flatnonzero(low <= limit)
            saved += len(low) - len(near)
            if not len(near):
                continue
            done += len(near)
            d = to_one(points[near], query)
            if children:
                bounds = np.maximum(d - radius[near], 0.0)
                for i in np.flatnonzero(bounds <= limit):
                    heapq.heappush(heap, (max(bound, float(bounds[i])), count, children[near[i]], float(d[i])))
                    count += 1
                continue
            for key, row in score(rows[near[d <= limit]]):
                item = (tuple(-x for x in key), row)
                if len(best) < k:
                    heapq.heappush(best, item)
                elif item > best[0]:
                    heapq.heapreplace(best, item)
        return [row for _, row in sorted(best, reverse=True)], done, saved


def lifted(vectors: np.ndarray, norm2: float) -> np.ndarray:
    """One coordinate more, so that all points have squared norm norm2: then nearer is the same as larger inner product."""
    sq = (vectors * vectors).sum(1)
    return np.concatenate([vectors, np.sqrt(np.maximum(norm2 - sq, 0.0))[:, None]], axis=1)


def quantized(vectors: DataFrame, scale: int = 1024, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """vec_id, v (whole numbers as doubles), dims. Vectors that are null or hold nulls or non-finite numbers, and null ids, take no part."""
    fine = F.col(vec_col).isNotNull() & F.col(id_col).isNotNull() & (F.size(vec_col) > 0) & F.forall(vec_col, lambda x: F.coalesce(~F.isnan(x) & (F.abs(x) < float("inf")), F.lit(False)))
    v = F.transform(vec_col, lambda x: F.floor(x.cast("double") * scale).cast("double"))
    return vectors.where(fine).select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v"), F.size(vec_col).alias("dims"))


def build_index(vectors: DataFrame, shard_rows: int = SHARD) -> DataFrame:
    """dims, shard, norm2, vectors, tree: every vector is in just one tree, of about shard_rows vectors of one length. Written to the shared folder.

    vectors: as `quantized` gives them. Shards are dealt by a hash of the id, so no key of the data can be hot.
    """
    vectors = settle(vectors, "vectors")
    sizes = vectors.groupBy("dims").agg(F.count("*").alias("n"), F.max(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)).alias("norm2"))
    dealt = vectors.join(sizes, "dims")  # one row for each length of vector; broadcast where these are few
    shard = F.pmod(F.xxhash64("vec_id", "v"), F.ceil(F.col("n") / F.lit(shard_rows)))

    def build(key, table):
        import pyarrow as pa

        ids = np.asarray(table.column("vec_id").to_numpy()).astype(np.int64)
        dims, norm2 = key[0].as_py(), table.column("norm2")[0].as_py()
        v = np.array(table.column("v").combine_chunks().flatten().to_numpy(zero_copy_only=False), dtype=np.float64).reshape(len(ids), dims)
        order = np.argsort(ids, kind="stable")
        ids, v = ids[order], v[order]
        cells = {"dims": pa.array([dims], pa.int32()), "shard": pa.array([key[1].as_py()], pa.int64()), "norm2": pa.array([norm2], pa.float64())}
        return pa.table(cells | {"vectors": pa.array([pickle.dumps((ids, v), protocol=5)], pa.binary()), "tree": pa.array([MTree(lifted(v, norm2)).stored()], pa.binary())})

    trees = dealt.withColumn("shard", shard).select("dims", "shard", "norm2", "vec_id", "v").groupBy("dims", "shard").applyInArrow(build, "dims int, shard long, norm2 double, vectors binary, tree binary")
    return settle(trees, "metric-index")


def search_index(queries: DataFrame, index: DataFrame, k: int = 10, block: int = BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score, computed: for each query the k candidates of largest inner product, ties to smaller ids; its own id is no candidate.

    queries: as `quantized` gives them. Blocks of queries meet each tree once, and a tree answers with k rows a query, so what is shuffled
    is queries times trees times k. A query whose length no vector has gets no rows. Repeated ids among the vectors are candidates of their own.
    """
    n = queries.count()
    blocks = max(1, -(-n // block))
    packed = queries.groupBy("dims", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block")).agg(F.collect_list(F.struct("vec_id", "v")).alias("queries"))
    shards = index.select("dims", "shard")
    jobs = packed.select("dims", "block", "queries").join(shards, "dims")  # one row for a block and a tree
    jobs = jobs.repartition(max(1, min(4096, blocks * 8)), "dims", "shard", "block").join(index, ["dims", "shard"])

    def search(batches):
        import pyarrow as pa

        for batch in batches:
            for i in range(batch.num_rows):
                ids, v = pickle.loads(batch.column("vectors")[i].as_py())
                tree = MTree.read(batch.column("tree")[i].as_py())
                norm2 = batch.column("norm2")[i].as_py()
                out: list[tuple] = []
                for q in batch.column("queries")[i].as_py():
                    x = np.array(q["v"])
                    point = np.append(x, 0.0)
                    own = float(x @ x)
                    exact = np.sqrt(own) * np.sqrt(norm2) < WHOLE  # then each sum on the way to a product is a whole number that float64 holds

                    def products(rows):
                        if exact:
                            return (v[rows] @ x).astype(np.int64).tolist()
                        whole = [int(c) for c in x.tolist()]
                        return [sum(int(a) * b for a, b in zip(v[r].tolist(), whole)) for r in rows.tolist()]

                    def score(rows):
                        return [((float(np.sqrt(max(own + norm2 - 2 * p, 0.0))), -p, int(ids[r])), int(r)) for p, r in zip(products(rows), rows.tolist()) if ids[r] != q["vec_id"]]

                    found, done, saved = tree.search(point, k, score)
                    out += [(q["vec_id"], int(ids[r]), p, done, saved) for r, p in zip(found, products(np.array(found, np.int64)))]
                cols = list(zip(*out)) if out else [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["query_id", "vec_id", "score", "computed", "saved"])

    found = jobs.select("queries", "vectors", "tree", "norm2").mapInArrow(search, "query_id long, vec_id long, score long, computed long, saved long")
    best = F.slice(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("minus"), "vec_id"))), 1, k)
    merged = found.groupBy("query_id").agg(best.alias("best"), F.count("*").alias("n"))
    return merged.select("query_id", F.posexplode("best").alias("at", "b")).select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("b.vec_id").alias("vec_id"), (-F.col("b.minus")).alias("score"))


def op8_metric_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """query_id, rank, vec_id, score."""
    vectors = quantized(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    return search_index(vectors.where(F.pmod("vec_id", F.lit(100)) == 0), build_index(vectors))


OP8_SQL = """
WITH q AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * CAST(x AS DOUBLE))) AS v
  FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT a.vec_id AS query_id, b.vec_id AS vec_id, CAST(list_inner_product(a.v, b.v) AS BIGINT) AS score
  FROM q a JOIN q b ON a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE a.vec_id % 100 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""
