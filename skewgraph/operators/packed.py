"""Edges as packed slices, and what slices ask the blocks of vertices.

Arrays travel as bytes: planes of their bytes, compressed.  Vertices are dealt into blocks by a
hash.  A slice of edges is sent to nobody: for each batch of its edges it asks the blocks about
its vertices, each once, so that the edges of a hub never meet."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arcs import slices
from .checkpoints import cut

#: Edges of a slice; rows that go back to Spark at once.
EDGES, ROWS = 1 << 20, 1 << 16
MESSAGE = "graph int, step int, to long, what string, origin long, n long, data binary"
TYPES = {"graph": pa.int32(), "step": pa.int32(), "to": pa.int64(), "what": pa.string(), "origin": pa.int64(), "n": pa.int64(), "data": pa.binary()}


def squeeze(*arrays: np.ndarray) -> bytes:
    codec, out = pa.Codec("zstd", compression_level=1), []
    for x in arrays:
        planes = np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.dtype.itemsize).T.tobytes()
        data = codec.compress(planes, asbytes=True)
        out += [len(data).to_bytes(8, "little"), len(x).to_bytes(8, "little"), data]
    return b"".join(out)


def expand(data: bytes, *dtypes) -> list[np.ndarray]:
    codec, out, at = pa.Codec("zstd"), [], 0
    for t in map(np.dtype, dtypes):
        size, n = (int.from_bytes(data[i : i + 8], "little") for i in (at, at + 8))
        planes = codec.decompress(data[at + 16 : at + 16 + size], n * t.itemsize, asbytes=True)
        out.append(np.array(np.frombuffer(planes, np.uint8).reshape(t.itemsize, n).T, order="C").view(t).reshape(n))
        at += 16 + size
    return out


def rows_of(columns: dict[str, np.ndarray]) -> Iterator[pa.RecordBatch]:
    n = len(next(iter(columns.values())))
    for low in range(0, n, ROWS):
        yield pa.RecordBatch.from_pydict({k: pa.array(x[low : low + ROWS]) for k, x in columns.items()})


def keys(df: DataFrame) -> list[str]:
    """``graph`` where rows of several graphs (numbers from 0) stand in one table."""
    return ["graph"] if "graph" in df.columns else []


def keyed(df: DataFrame) -> DataFrame:
    return df if keys(df) else df.withColumn("graph", F.lit(0))


def split(*columns: np.ndarray) -> Iterator[tuple[list[int], np.ndarray]]:
    """Values of the columns, and the rows that have them, in their order."""
    order = np.lexsort(columns[::-1])
    new = np.append(True, np.any([x[order[1:]] != x[order[:-1]] for x in columns], axis=0))
    ends = [*np.flatnonzero(new).tolist(), len(order)]
    return (([int(x[order[i]]) for x in columns], order[i:j]) for i, j in zip(ends[:-1], ends[1:], strict=True))


def pack(edges: DataFrame) -> DataFrame:
    """graph, step, data: src and dst, and where edges have it their step, written once."""

    def run(batches):
        for t in slices(batches, EDGES):
            graph, step, src, dst = (t[c].to_numpy() for c in ("graph", "step", "src", "dst"))
            found = [(*at, squeeze(*(np.diff(x[rows], prepend=0) for x in (src, dst)))) for at, rows in split(graph, step)]
            graph, step, data = zip(*found, strict=True)
            yield pa.RecordBatch.from_pydict({"graph": pa.array(graph, pa.int32()), "step": pa.array(step, pa.int32()), "data": pa.array(data, pa.binary())})

    step = F.col("step") if "step" in edges.columns else F.lit(0).alias("step")
    return cut(keyed(edges).select("graph", "src", "dst", step).mapInArrow(run, "graph int, step int, data binary"))


def unpack(slices_: DataFrame) -> DataFrame:
    """graph, src, dst of what ``pack`` made."""

    def run(batches):
        for b in batches:
            for graph, data in zip(b["graph"].to_pylist(), b["data"], strict=True):
                src, dst = (np.cumsum(x) for x in expand(data.as_py(), "<i8", "<i8"))
                yield from rows_of({"graph": np.full(len(src), graph, np.int32), "src": src, "dst": dst})

    return slices_.select("graph", "data").mapInArrow(run, "graph int, src long, dst long")


def keep(edges: DataFrame) -> DataFrame:
    """The same edges, written once."""
    return unpack(pack(edges.select(*keys(edges), "src", "dst"))).select(*keys(edges), "src", "dst")


def block_of(v: np.ndarray, blocks: int) -> np.ndarray:
    mixed = v.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((mixed >> np.uint64(33)) % np.uint64(blocks)).astype(np.int64)


def message(rows: Iterable[tuple]) -> pa.Table:
    columns = list(zip(*rows, strict=True)) or [()] * len(TYPES)
    return pa.table({k: pa.array(x, t) for (k, t), x in zip(TYPES.items(), columns, strict=True)})


def bounds(v: np.ndarray, blocks: int) -> Iterator[tuple[int, int, int]]:
    """Block, begin and end of the vertices ``v``, that are in order of their blocks."""
    ends = np.searchsorted(block_of(v, blocks), np.arange(blocks + 1))
    return ((b, i, j) for b, (i, j) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)) if i < j)


def ask(blocks: int):
    """Of edges with their batch: ``edges`` (vertices, and where in them both ends are) to the
    slice itself, ``ask`` (vertices and how many edges end there) to blocks."""

    def run(batches):
        part = TaskContext.get().partitionId()
        for k, t in enumerate(slices(batches, EDGES)):
            graph, batch, src, dst = (t[c].to_numpy() for c in ("graph", "batch", "src", "dst"))
            for (g, step), rows in split(graph, batch):
                yield from message((g, *x) for x in one(step, part << 32 | k, src[rows], dst[rows])).to_batches()

    def one(step, me, src, dst):
        v, at = np.unique(np.concatenate([src, dst]), return_inverse=True)
        order = np.argsort(block_of(v, blocks), kind="stable")
        back = np.empty(len(v), np.uint32)
        back[order] = np.arange(len(v))
        v, at = v[order], back[at]
        n = np.bincount(at, minlength=len(v)).astype(np.uint32)
        yield step, me, "edges", me, len(src), squeeze(v, at[: len(src)], at[len(src) :])
        for b, i, j in bounds(v, blocks):
            yield step, b, "ask", me, j - i, squeeze(v[i:j], n[i:j])

    return run


def meet(table: DataFrame, cells: int):
    """Rows by whom they go to, in ``cells`` partitions."""
    return table.repartition(cells, "graph", "to").groupBy("graph", "to")
