"""Exact top-k search by inner product: a KD-tree per shard, searched best first.

The vectors are read as Arrow batches; a batch of bounded size is a shard. Median splits along the
widest axis make its tree, and every node has its tight bounding box. Each query keeps the nodes it may
still open, by the greatest inner product that their boxes allow; it opens the best one first, and ends
where that bound falls below its kth score. The kth scores are carried from shard to shard within a
task, so later shards open fewer nodes. All queries of a block walk the tree together, a step at a time.

Queries come in broadcast blocks of at most `block` rows (about), one after the other: a pass writes its
best rows and its broadcast is given back before the next one is made, so neither driver nor workers ever
hold more than one block. A task returns k rows a query, and the final ranking takes the best k of those.

Defined results: a null vector, or one with a null or non-finite component, takes no part, nor does
a null id. Vectors of unequal length are compared as if the shorter one ended in zeros. Repeated
ids are rows of their own as candidates; a query never meets candidates of its own id, and a
repeated query id is asked once, with the smallest of its vectors. Ties go to the smaller id. Scores are
worked out in doubles: exact while their absolute terms sum to less than 2^53, an error beyond.
An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from orgspan.llm.common import arrow_schema, read, stored

FOUND = "query_id long, vec_id long, score long"


def grid(vector: Column, scale: int = 64) -> Column:
    return F.transform(vector, lambda x: F.floor(F.lit(float(scale)) * x.cast("double")).cast("long"))


def usable(vector: Column) -> Column:
    return vector.isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")))


def matrix(rows: list, width: int) -> np.ndarray:
    out = np.zeros((len(rows), width))
    for k, row in enumerate(rows):
        out[k, : len(row)] = row[:width]
    return out


class Node:
    """Rows of a shard with their tight box; a leaf, or two halves around the median of the widest axis."""

    def __init__(self, points: np.ndarray, rows: np.ndarray):
        part = points[rows]
        self.rows, self.low, self.high, self.halves = rows, part.min(0), part.max(0), ()

    def bound(self, queries: np.ndarray) -> np.ndarray:
        """The greatest inner product of each query with any point of the box."""
        return np.maximum(queries, 0) @ self.high + np.minimum(queries, 0) @ self.low


def tree_of(points: np.ndarray, leaf: int) -> list[Node]:
    """The nodes of the shard's tree, the root first; halves are numbers of nodes."""
    nodes = [Node(points, np.arange(len(points)))]
    for node in nodes:  # grows while it is walked
        if len(node.rows) <= leaf or not (node.high > node.low).any():
            continue
        order = np.argpartition(points[node.rows, int(np.argmax(node.high - node.low))], len(node.rows) // 2)
        node.halves = (len(nodes), len(nodes) + 1)
        nodes += [Node(points, node.rows[part]) for part in (order[: len(order) // 2], order[len(order) // 2 :])]
    return nodes


class Best:
    """The best k (score, id) of every query so far; equal scores go to the smaller id."""

    def __init__(self, n: int, k: int):
        self.k, self.scores, self.ids = k, np.full((n, k), -np.inf), np.full((n, k), np.iinfo(np.int64).max)

    def offer(self, who: np.ndarray, scores: np.ndarray, ids: np.ndarray) -> None:
        scores = np.concatenate([self.scores[who], scores], axis=1)
        ids = np.concatenate([self.ids[who], ids], axis=1)
        order = np.lexsort((ids, -scores), axis=1)[:, : self.k]
        self.scores[who], self.ids[who] = np.take_along_axis(scores, order, 1), np.take_along_axis(ids, order, 1)


def search_shard(points: np.ndarray, ids: np.ndarray, queries: np.ndarray, query_ids: np.ndarray, best: Best, leaf: int) -> int:
    """Walks every query through the shard's tree, best node first; returns how many (query, node) were opened."""
    if not len(points) or not len(queries):
        return 0
    tree, everyone, opened = tree_of(points, leaf), np.arange(len(queries)), 0
    bounds = np.full((len(queries), len(tree)), -np.inf)  # of the nodes that a query may still open
    bounds[:, 0] = tree[0].bound(queries)
    while True:
        goal = bounds.argmax(1)
        top = bounds[everyone, goal]
        alive = np.flatnonzero((top > -np.inf) & (top >= best.scores[:, -1]))
        if not len(alive):
            return opened
        opened += len(alive)
        bounds[alive, goal[alive]] = -np.inf
        by_node = alive[np.argsort(goal[alive], kind="stable")]
        for who in np.split(by_node, np.flatnonzero(np.diff(goal[by_node])) + 1):
            node = tree[goal[who[0]]]
            for half in node.halves:
                bounds[who, half] = tree[half].bound(queries[who])
            if not node.halves:
                scores = queries[who] @ points[node.rows].T
                scores[query_ids[who][:, None] == ids[node.rows][None, :]] = -np.inf
                best.offer(who, scores, np.broadcast_to(ids[node.rows], scores.shape))


def top_k(candidates: DataFrame, queries: DataFrame, k: int = 20, block: int = 20_000, leaf: int = 256, shard: int = 8192, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k best candidates of every query."""
    spark = candidates.sparkSession
    pick = lambda df: df.where(usable(F.col(vector_col)) & F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), grid(F.col(vector_col)).alias("v"))
    asked = pick(queries).groupBy("id").agg(F.min("v").alias("v"))
    n = asked.count()
    blocks = max(1, -(-n // block))
    schema = arrow_schema(FOUND)
    found = None
    for number in range(blocks):
        part = asked.where(F.pmod(F.xxhash64("id"), F.lit(blocks)) == number).collect()  # about `block` rows
        width = max((len(r.v) for r in part), default=0)
        held = spark.sparkContext.broadcast((np.array([r.id for r in part], np.int64), matrix([r.v for r in part], width)))

        def scan(batches: Iterable[pa.RecordBatch], held=held, width=width) -> Iterator[pa.RecordBatch]:
            query_ids, vectors = held.value
            best = Best(len(query_ids), k)
            for batch in batches if len(query_ids) else ():
                for at in range(0, batch.num_rows, shard):
                    piece = batch.slice(at, shard)
                    column = piece.column("v")
                    sizes = column.value_lengths().to_numpy()
                    flat = column.flatten().to_numpy()
                    points = flat.reshape(-1, width).astype(float) if (sizes == width).all() and width else matrix(column.to_pylist(), width)
                    if len(points) and np.abs(vectors).max(0) @ np.abs(points).max(0) >= 2**53:
                        raise ValueError("inner products beyond 2^53")
                    search_shard(points, piece.column("id").to_numpy(), vectors, query_ids, best, leaf)
            at, slot = np.nonzero(best.scores > -np.inf)
            yield pa.record_batch([query_ids[at], best.ids[at, slot], best.scores[at, slot].astype(np.int64)], schema=schema)

        best_rows = pick(candidates).mapInArrow(scan, FOUND)
        if blocks > 1:
            best_rows = stored(best_rows)
            held.destroy()
        found = best_rows if found is None else found.unionByName(best_rows)
    ranked = found.withColumn("rank", F.row_number().over(W.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = read(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return top_k(vectors, vectors.where(F.col("vec_id") % 20 == 0))


NAME = "op9_vector_search"
SQL = """
with v as (select vec_id, list_transform(embedding, lambda x: cast(floor(64 * cast(x as double)) as bigint)) as e from embeddings
           where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select q.vec_id as query_id, c.vec_id, cast(list_inner_product(q.e, c.e) as bigint) as score from v q join v c on q.vec_id % 20 = 0 and q.vec_id <> c.vec_id),
r as (select query_id, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) as rank, vec_id, score from s)
select query_id, rank, vec_id, score from r where rank <= 20
"""
