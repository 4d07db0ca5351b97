"""Exact top-k by inner product with the threshold algorithm.

Vectors are quantised to floor(scale * x) and packed into blocks; each block carries, for
each dimension, the order of its rows by that component (the sorted lists).  A query
reads all lists from the end that raises its score, deeper each round, scores rows at
first sight and stops when its k-th best score exceeds the bound, the score that a row
standing at the present depth in every list would have.  The k best of all blocks are
merged; a task hands each query's k-th best score so far on to its next block, whose search
stops as soon as the bound falls below it.  Query blocks meet data blocks by an equi-join on
(dimension, salt); query blocks are small and are copied once for each salt, so neither side
is broadcast.

Vectors that are null, empty or hold null or non-finite components (before or after scaling)
take no part, nor do rows without a vec_id, and vectors of different lengths are not compared.
Equal scores: the smaller vec_id first; repeated rows of one vec_id are candidates of their
own.  Sums are exact for components of any size; a score outside 64 bits is given, ranked and
tied as the end of that range.  Empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

BLOCK_ROWS = 4096
QUERY_ROWS = 1024
FIRST_DEPTH = 4
PACKED = "dim int, n int, ids binary, vectors binary, lists binary"
ENDS = (-(2**63), 2**63 - 1)
FOUND = "query_id long, vec_id long, score long"


def usable(vectors: DataFrame, scale: int) -> DataFrame:
    """vec_id, v (array<double> of whole numbers, floor(scale * x)) of the vectors that take part."""
    x = F.transform(F.col("embedding").cast("array<double>"), lambda c: c * scale)
    bad = F.exists("v", lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), x.alias("v"))
    rows = rows.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & ~bad)
    # from 2 ** 52 on doubles are whole
    return rows.select("vec_id", F.transform("v", lambda c: F.when(F.abs(c) < 2.0**52, F.floor(c).cast("double")).otherwise(c)).alias("v"))


def _pack(limit: int, lists: bool):
    def block(ids, rows):
        x = np.array(rows, np.float64)
        order = np.argsort(x, axis=0, kind="stable").T.astype("<i4") if lists else np.zeros(0, "<i4")
        return x.shape[1], len(ids), np.array(ids, "<i8").tobytes(), x.tobytes(), order.tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[list, list]] = {}

        def emit(blocks):
            kinds = (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array([b[i] for b in blocks], k) for i, k in enumerate(kinds)], names=["dim", "n", "ids", "vectors", "lists"])

        for batch in batches:
            done = []
            for i, v in zip(common.column(batch, "vec_id").to_pylist(), common.column(batch, "v").to_pylist(), strict=True):
                ids, rows = held.setdefault(len(v), ([], []))
                ids.append(i)
                rows.append(v)
                if len(ids) == limit:
                    done.append(block(*held.pop(len(v))))
            if done:
                yield emit(done)
        if held:
            yield emit([block(*x) for x in held.values()])

    return run


class Lists:
    """Sorted lists of one block and threshold searches over them."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, order: np.ndarray):
        self.ids, self.order = ids, order
        # float64 sums of products below 2**53 are exact and fast; else Python integers
        self.exact = float(np.abs(x).max(initial=0)) < 2**20 and x.shape[1] <= 2**13
        self.x = x if self.exact else _whole(x)
        self.low = np.take_along_axis(self.x, order.T, 0)  # row t: the t-th smallest of each list

    def top(self, query_id: int, q: np.ndarray, k: int, least: float = -math.inf) -> tuple[np.ndarray, np.ndarray]:
        """The k best rows, but for those of scores under ``least``."""
        n = len(self.ids)
        if not self.exact or float(np.abs(q).max(initial=0)) >= 2**20:
            q = _whole(q)
        seen = np.zeros(n, bool)
        best_ids, best = np.zeros(0, np.int64), np.zeros(0, q.dtype)
        at, depth = 0, min(n, FIRST_DEPTH)
        used = np.flatnonzero(q != 0)  # lists of a zero weight change no score
        up = q[used] > 0
        while n:
            if len(used) == 0:
                depth, fresh = n, np.arange(n)
            else:
                heads, tails = self.order[used[~up], at:depth], self.order[used[up], n - depth : n - at]
                fresh = np.unique(np.concatenate([heads.ravel(), tails.ravel()]))
                fresh = fresh[~seen[fresh]]
            seen[fresh] = True
            fresh = fresh[self.ids[fresh] != query_id]
            score = np.clip(self.x[fresh] @ q, *ENDS) if len(fresh) else best[:0]
            best_ids, best = np.concatenate([best_ids, self.ids[fresh][score >= least]]), np.concatenate([best, score[score >= least]])
            keep = np.lexsort((best_ids, -best))[:k]
            best_ids, best = best_ids[keep], best[keep]
            if depth == n:
                break
            bound = (self.low[depth - 1, used[~up]] @ q[used[~up]]) + (self.low[n - depth, used[up]] @ q[used[up]])
            if bound < least or (len(best) == k and best[-1] > bound):
                break
            at, depth = depth, min(n, depth * 2)
        return best_ids, best


def _whole(x: np.ndarray) -> np.ndarray:
    """The whole numbers of ``x`` as Python integers."""
    return np.array([int(v) for v in x.ravel().tolist()], object).reshape(x.shape)


def _search(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common.vacate()
        least: dict[bytes, list] = {}  # k-th best scores of a block's queries so far: a number a query
        last, lists = None, None
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                dim = row["dim"]
                if row["ids"] != last:
                    x = np.frombuffer(row["vectors"], np.float64).reshape(-1, dim)
                    last, lists = row["ids"], Lists(np.frombuffer(row["ids"], "<i8"), x, np.frombuffer(row["lists"], "<i4").reshape(dim, -1))
                queries = np.frombuffer(row["q_vectors"], np.float64).reshape(-1, dim)
                floors = least.setdefault(hashlib.blake2b(row["q_ids"] + row["q_vectors"], digest_size=16).digest(), [-math.inf] * len(queries))
                out: list[list] = [[], [], []]
                for j, (name, q) in enumerate(zip(np.frombuffer(row["q_ids"], "<i8").tolist(), queries, strict=True)):
                    ids, scores = lists.top(name, q, k, floors[j])
                    if len(ids) == k:
                        floors[j] = max(floors[j], scores[-1])
                    out[0] += [name] * len(ids)
                    out[1] += ids.tolist()
                    out[2] += [int(s) for s in scores]
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names=["query_id", "vec_id", "score"])

    return run


def top_k(data: DataFrame, queries: DataFrame, k: int = 10, scale: int = 1024) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` best rows of ``data`` for each of ``queries``,
    both (vec_id, embedding).  A row is no candidate of the query with its own vec_id."""
    spark = data.sparkSession
    salts = common.partitions(spark)
    scratch = common.Scratch(spark, "threshold")
    # written once: block contents depend on batches, and the lists are built only once
    blocks = scratch.write(usable(data, scale).mapInArrow(_pack(BLOCK_ROWS, True), PACKED), "blocks", keep=True)
    blocks = blocks.withColumn("salt", F.pmod(F.xxhash64("ids"), F.lit(salts)).cast("int"))
    asked = scratch.write(usable(queries, scale).mapInArrow(_pack(QUERY_ROWS, False), PACKED).select("dim", F.col("ids").alias("q_ids"), F.col("vectors").alias("q_vectors")), "queries", keep=True)
    asked = asked.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    found = blocks.hint("shuffle_hash").join(asked, ["dim", "salt"]).drop("salt", "n").mapInArrow(_search(k), FOUND)
    # a rank limit over a window keeps k rows a query in each task before the exchange
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = common.table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return top_k(vectors, vectors.where("vec_id % 100 = 0"))


ORACLE = """
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(1024 * x::double)::bigint) as v from embeddings
  where embedding is not null and len(embedding) > 0
    and not list_bool_or(list_transform(embedding, lambda x: x is null or not isfinite(x)))),
s as (
  select q.vec_id as query_id, d.vec_id, list_inner_product(q.v::double[], d.v::double[])::bigint as score
  from v q, v d where q.vec_id % 100 = 0 and q.vec_id <> d.vec_id and len(q.v) = len(d.v))
select query_id, rank::int as rank, vec_id, score
from (select *, row_number() over (partition by query_id order by score desc, vec_id) as rank from s) where rank <= 10
"""
