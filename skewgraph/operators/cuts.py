"""Graph partitioners by hashes: each returns src, dst, shard.

No vertex-sized window or list is needed: a cut is a column expression over the edges,
and for the hybrid cut one in-degree aggregate whose high part is small."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import pair_hash, sql_pair_hash, sql_vertex_hash, vertex_hash
from . import degrees as deg

S, D = "src", "dst"


def near_square(p: int) -> tuple[int, int]:
    """Rows and columns of the most even grid of p cells."""
    r = next(r for r in range(math.isqrt(p), 0, -1) if p % r == 0)
    return r, p // r


def random_cut(edges: DataFrame, p: int) -> DataFrame:
    return edges.select("src", "dst", pair_hash(S, D, p).alias("shard"))


def grid_cut(edges: DataFrame, p: int, fallback: str = "error") -> DataFrame:
    """An edge goes to a cell that both ends' row-and-column sets hold.

    ``fallback``: 'error' refuses grids with sides of ratio over 2, 'pad' takes the next
    square and folds the surplus cells back."""
    r, c = near_square(p)
    if c > 2 * r:
        if fallback == "error":
            raise ValueError(f"{p} shards form no near-square grid")
        side = math.isqrt(p - 1) + 1
        return _grid(edges, side, side).withColumn("shard", (F.col("shard") % p).cast("int"))
    return _grid(edges, r, c)


def _grid(edges: DataFrame, r: int, c: int) -> DataFrame:
    p = r * c
    hs, hd = vertex_hash(S, p), vertex_hash(D, p)
    row = lambda h: F.floor(h / c).cast("int")
    first, second = row(hs) * c + hd % c, row(hd) * c + hs % c
    return edges.select("src", "dst", F.when(pair_hash(S, D, 2) == 0, first).otherwise(second).cast("int").alias("shard"))


def two_d_cut(edges: DataFrame, p: int) -> DataFrame:
    """Source picks the column, target the row of a square matrix folded onto p shards."""
    q = math.isqrt(p - 1) + 1
    return edges.select("src", "dst", ((vertex_hash(S, q) * q + vertex_hash(D, q)) % p).cast("int").alias("shard"))


def edge_cut(edges: DataFrame, p: int, ghost: bool = False) -> DataFrame:
    """Vertices are hashed; an edge stands at its source's shard, with ``ghost`` also at its
    target's."""
    if not ghost:
        return edges.select("src", "dst", vertex_hash(S, p).alias("shard"))
    return edges.select("src", "dst", F.explode(F.array_distinct(F.array(vertex_hash(S, p), vertex_hash(D, p)))).alias("shard"))


def hybrid_cut(edges: DataFrame, p: int, theta: int | None = None, direction: str = "in") -> DataFrame:
    """Edges of a low vertex stand together at its hash; those of a high one are spread by
    their other end.  theta None: all low; 0: all vertices with edges are high."""
    own, other = (D, S) if direction == "in" else (S, D)
    if theta is None:
        return edges.select(*edges.columns, vertex_hash(own, p).alias("shard"))
    high = deg.high_ids(edges, theta, direction)
    marked = edges.join(high, F.col(own) == high["id"], "left")
    return marked.select(*edges.columns, F.when(F.col("high"), vertex_hash(other, p)).otherwise(vertex_hash(own, p)).alias("shard"))


def hybrid_from_adjacency(lists: DataFrame, p: int, theta: int) -> DataFrame:
    """Same from rows dst, indeg, srcs: the degree is in the record, no count and no reassignment."""
    rows = lists.select("dst", "indeg", F.explode("srcs").alias("src"))
    return rows.select("src", "dst", F.when(F.col("indeg") > theta, vertex_hash(S, p)).otherwise(vertex_hash(D, p)).alias("shard"))


CUTS = {
    "random": random_cut, "grid": grid_cut, "two_d": two_d_cut, "edge": edge_cut,
    "edge_ghost": lambda e, p: edge_cut(e, p, ghost=True), "low": lambda e, p: hybrid_cut(e, p, None), "high": lambda e, p: hybrid_cut(e, p, 0),
    "hybrid": lambda e, p, theta=None: hybrid_cut(e, p, deg.default_theta(p) if theta is None else theta),
    "hybrid_out": lambda e, p: hybrid_cut(e, p, deg.default_theta(p), "out"),
}


def partition(edges: DataFrame, method: str, p: int, **options) -> DataFrame:
    from . import greedy

    return (CUTS | greedy.CUTS)[method](edges, p, **options)


def partition_and_masters(edges: DataFrame, method: str, p: int, **options) -> tuple[DataFrame, DataFrame | None]:
    """Placement, and v, shard of the masters that the cut chose (None: elected by hash)."""
    from . import greedy

    if method in greedy.ELECT:
        return greedy.ELECT[method](edges, p, **options)
    return partition(edges, method, p, **options), None


def save_partitioned(placement: DataFrame, path: str, p: int) -> None:
    """Writes a placement once for later runs: a folder a shard, rows in order of target."""
    place(placement, p).sortWithinPartitions("shard", "dst", "src").write.partitionBy("shard").parquet(path)


def load_partitioned(spark, path: str) -> DataFrame:
    """A saved placement; a filter on ``shard`` reads its folders only."""
    return spark.read.parquet(path).withColumn("shard", F.col("shard").cast("int"))


def place(placement: DataFrame, p: int) -> DataFrame:
    """Rows of a shard in one partition of its own, at p partitions; keep ``shard`` in later keys."""
    return placement.repartitionById(p, F.col("shard"))


def sql_cut(graph: str, method: str, p: int, theta: int | None = None) -> str:
    """The same cuts as SQL over an edge query."""
    hs, hd, hp = sql_vertex_hash("src", p), sql_vertex_hash("dst", p), sql_pair_hash("src", "dst", p)
    q = math.isqrt(p - 1) + 1
    r, c = near_square(p)
    theta = deg.default_theta(p) if theta is None else theta
    plain = {
        "random": hp,
        "grid": f"case when {sql_pair_hash('src', 'dst', 2)} = 0 then {hs} // {c} * {c} + {hd} % {c} else {hd} // {c} * {c} + {hs} % {c} end",
        "two_d": f"({sql_vertex_hash('src', q)} * {q} + {sql_vertex_hash('dst', q)}) % {p}",
        "edge": hs, "low": hd, "high": hs,
    }
    if method in plain:
        return f"select src, dst, ({plain[method]})::int as shard from ({graph})"
    if method == "edge_ghost":
        return f"select distinct src, dst, shard from (select src, dst, {hs} as shard from ({graph}) union all select src, dst, {hd} from ({graph}))"
    own, mine, other = ("dst", hd, hs) if method == "hybrid" else ("src", hs, hd)
    return f"select src, dst, case when count(*) over (partition by {own}) > {theta} then {other} else {mine} end as shard from ({graph})"
