"""Helpers shared by the training-data operators: shared folders, slices, memo, ranges."""

from __future__ import annotations

import ctypes
import gc
import re
import sys
import uuid
from collections.abc import Callable, Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

DEFAULT_SHARED = "file:///tmp/checkpoints/skewgraph"

#: UTF-8 bytes of white space beyond ASCII.
WIDE_SPACE = re.compile(rb"\xc2[\x85\xa0]|\xe1\x9a\x80|\xe2\x80[\x80-\x8a\xa8\xa9\xaf]|\xe2\x81\x9f|\xe3\x80\x80")
ASCII_SPACE = np.zeros(256, bool)
ASCII_SPACE[[0x20, *range(0x09, 0x0E)]] = True

ROOT = str(Path(__file__).resolve().parents[2])


def reach(spark: SparkSession) -> None:
    """Lets Python workers started from now on import this package where it is on a shared
    path; a cluster without one ships it with --py-files."""
    places = spark.sparkContext.environment.get("PYTHONPATH", "").split(":")
    if ROOT not in places:
        spark.sparkContext.environment["PYTHONPATH"] = ":".join(filter(None, [ROOT, *places]))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    reach(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (spark.checkpoint.dir); set only where unset."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and (held := sc._jsc.sc().getCheckpointDir()).isDefined():
        found = held.get()
    if not found:
        found = f"{DEFAULT_SHARED}-{sc.applicationId}"
        sc.setCheckpointDir(found)
    return found.rstrip("/")


def delete(spark: SparkSession, path: str) -> None:
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


class Scratch:
    """Tables written to the shared folder, so that lineage ends there and a lost
    executor costs no recomputation.  Leaving the context deletes all that was not kept."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark, self.root = spark, f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
        self.paths: dict[str, bool] = {}

    def write(self, df: DataFrame, name: str, keep: bool = False) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").option("compression", "zstd").parquet(path)
        self.paths[path] = keep
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        path = f"{self.root}/{name}"
        self.paths.pop(path, None)
        delete(self.spark, path)

    def __enter__(self) -> Scratch:
        return self

    def __exit__(self, *_) -> None:
        for path, keep in self.paths.items():
            if not keep:
                delete(self.spark, path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def byte_slices(batch: pa.RecordBatch, column: str, limit: int) -> Iterator[pa.RecordBatch]:
    """Consecutive slices of about ``limit`` bytes of ``column`` (one row at least)."""
    sizes = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(column))), 0)
    start = total = 0
    for i, n in enumerate(sizes.to_pylist()):
        if i > start and total + n > limit:
            yield batch.slice(start, i - start)
            pa.default_memory_pool().release_unused()
            start, total = i, 0
        total += n
    if start < batch.num_rows:
        yield batch.slice(start)


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


class Memo(dict):
    """Two generations of remembered results: when the young one is full it becomes the
    old one, so memory is bounded and what recurs stays."""

    def __init__(self, limit: int):
        super().__init__()
        self.limit, self.old = limit, {}

    def turn(self) -> None:
        if len(self) >= self.limit:
            self.old = dict(self)
            self.clear()

    def recall(self, keys: list) -> list:
        """What is remembered of each key, None where nothing is."""
        found = list(map(self.get, keys))
        if self.old:
            for i, (key, value) in enumerate(zip(keys, found, strict=True)):
                if value is None and (value := self.old.get(key)) is not None:
                    self[key] = found[i] = value
        return found


def ragged(flat: np.ndarray, sizes: np.ndarray, index: np.ndarray) -> np.ndarray:
    """Rows ``index`` of a table of rows of ``sizes``, one behind the other in ``flat``."""
    starts, many = (np.cumsum(sizes) - sizes).astype(np.int32), sizes[index]
    shift = starts[index] - (np.cumsum(many) - many).astype(np.int32)
    at = np.repeat(shift, many)
    at += np.arange(len(at), dtype=np.int32)
    return flat[at]


#: New strings in some order, their numbers one behind the other, and how many are each one's.
Found = tuple[list[str], np.ndarray, np.ndarray]


class Remembered:
    """Rows of numbers by string: an Arrow array of strings and their numbers, one behind the
    other.  With more than ``limit`` strings those of the present call stay; strings of over
    ``longest`` bytes serve their own call only, so memory is bounded in bytes too."""

    def __init__(self, kind: str, limit: int, longest: int = 64):
        self.kind, self.limit, self.longest = np.dtype(kind), limit, longest
        self._set(pa.array([], pa.string()), np.zeros(0, self.kind), np.zeros(0, np.int64))

    def _set(self, known: pa.Array, flat: np.ndarray, sizes: np.ndarray) -> None:
        self.known, self.flat, self.sizes = known, flat, sizes

    def look_up(self, names: pa.Array, find: Callable[[list[str]], Found]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Numbers and sizes of strings, and the place of each of ``names`` (distinct) among
        them; ``find`` is asked for the new ones."""
        at = pc.index_in(names, value_set=self.known)
        if not at.null_count:
            return self.flat, self.sizes, at.to_numpy()
        fresh = at.is_null().to_numpy(zero_copy_only=False)
        place = pc.fill_null(at, 0).to_numpy().astype(np.int64)
        words, flat, sizes = find(names.filter(pa.array(fresh)).to_pylist())
        words = pa.array(words, pa.string())
        if len(self.known) + len(words) > self.limit:
            held = place[~fresh]
            self._set(self.known.take(pa.array(held)), ragged(self.flat, self.sizes, held), self.sizes[held])
            place[~fresh] = np.arange(len(held))
        place[fresh] = pc.index_in(names.filter(pa.array(fresh)), value_set=words).to_numpy() + len(self.known)
        all_flat, all_sizes = np.concatenate([self.flat, flat.astype(self.kind)]), np.concatenate([self.sizes, sizes])
        short = pc.less_equal(pc.binary_length(words), self.longest)
        keep = np.concatenate([np.ones(len(self.known), bool), short.to_numpy(zero_copy_only=False)])
        known = pa.concat_arrays([self.known, words.filter(short)])
        if keep.all():
            self._set(known, all_flat, all_sizes)
        else:
            self._set(known, all_flat[np.repeat(keep, all_sizes)], all_sizes[keep])
        return all_flat, all_sizes, place


def safe_chunks(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Texts cut before ASCII white space behind a visible character, and how many pieces are
    each text's (null: none).  No token of the byte-level split patterns holds white space
    after another character, and their only lookahead is for a character behind white space,
    so these cuts never change tokens.  Behind characters beyond ASCII there are cuts only
    where no white space beyond ASCII occurs."""
    text = pc.fill_null(texts.cast(pa.string()), "")
    if not len(text) or not text.buffers()[2]:
        return pa.array([], pa.string()), np.zeros(len(text), np.int64)
    bounds = np.frombuffer(text.buffers()[1], np.int32)[text.offset : text.offset + len(text) + 1]
    data = np.frombuffer(text.buffers()[2], np.uint8)[bounds[0] : bounds[-1]]
    bounds = bounds - bounds[0]
    if not len(data):
        return pa.array([], pa.string()), np.zeros(len(text), np.int64)
    mark = ASCII_SPACE[data]
    most = 0x7E if WIDE_SPACE.search(memoryview(data)) else 0xFF
    mark[1:] &= (data[:-1] > 0x20) & (data[:-1] != 0x7F) & (data[:-1] <= most)
    mark[0] = True
    mark[bounds[:-1][bounds[:-1] < len(data)]] = True
    starts = np.flatnonzero(mark)
    pieces = pa.StringArray.from_buffers(len(starts), pa.py_buffer(np.append(starts, len(data)).astype(np.int32)), pa.py_buffer(data))
    return pieces, np.diff(np.searchsorted(starts, bounds))


def per_text(values: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Sums of the pieces' values over each text's pieces."""
    upto = np.concatenate([[0], np.cumsum(values)])
    return np.diff(upto[np.concatenate([[0], np.cumsum(many)])])


_resident: dict = {}


def resident(key, make: Callable):
    """What ``make`` builds for ``key``, kept in this worker process until another key comes:
    a process that serves one operator after another holds one model or encoder at a time."""
    if key not in _resident:
        vacate()
        _resident[key] = make()
    return _resident[key]


def vacate() -> None:
    """Drops what is resident and gives its memory back to the system."""
    if not _resident:
        return
    _resident.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        ctypes.CDLL(None).malloc_trim(0)


def free_name(df: DataFrame, wanted: str) -> str:
    """``wanted``, with underscores in front as long as ``df`` has a column of that name in any case."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted = f"_{wanted}"
    return wanted


def held_out(doc_id: Column) -> Column:
    """crc32(doc_id as text) mod 4 = 2; a null id is not held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def range_bounds(df: DataFrame, key: str, parts: int, accuracy: int = 10_000) -> list:
    """At most ``parts - 1`` ascending cut points of ``key``: a bounded driver value."""
    if parts < 2:
        return []
    points = [i / parts for i in range(1, parts)]
    found = df.agg(F.percentile_approx(key, points, accuracy)).first()[0]
    return sorted(set(found or []))


def bucket_of(key: Column, bounds: list) -> Column:
    """How many cut points lie below ``key`` (nulls: 0), by a binary search over literals."""
    if not bounds:
        return F.lit(0)
    mid = len(bounds) // 2
    low, high = bounds[:mid], bounds[mid + 1 :]
    return F.when(F.coalesce(key <= F.lit(bounds[mid]), F.lit(True)), bucket_of(key, low)).otherwise(
        bucket_of(key, high) + (mid + 1)
    )
