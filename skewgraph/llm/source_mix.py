"""Mixing of sources to target weights by balanced sampling with the cube method.

A source of size S and target t takes every document floor(t / S) times and once more
with the fractional part as inclusion probability.  The flight phase moves a few
undecided probabilities at a time along the null space of the constraints (number of
documents, total size), until one of them is 0 or 1; a block of documents ends with two
undecided ones.  Those of all blocks fly again, until a source's remainder fits one
block; the landing phase drops the document count, then the size constraint.

Blocks are pieces of a source by a hash of the document, so a source of a third of all
rows is as many blocks as its rows need, and a task holds a pool of eight documents at a time.
Random numbers are seeded by source, block and seed; reruns agree.

Null texts have size 0.  Null sources form one source, last in order.  Repeated rows are
separate documents.
"""

from __future__ import annotations

import random
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

BLOCK_DOCS = 4096
WORDS = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
EDGE = 1e-9
POOL = 8


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = 3) -> DataFrame:
    """src, source, n_docs, source_size, target of ``sizes`` (source, n_docs, source_size).

    Water-filling in closed form: with sources in order of cap / weight, those before some
    place are capped and the rest share what is left by weight.  One row a source."""
    numbered = sizes.withColumn("src", F.row_number().over(Window.orderBy(F.col("source").isNull(), "source")) - 1)
    w = F.element_at(F.array(*map(F.lit, weights)), (F.col("src") % len(weights) + 1).cast("int")).cast("double")
    rows = numbered.withColumn("w", w).withColumn("cap", F.col("source_size").cast("double") * most)
    order = Window.orderBy(F.col("cap") / F.col("w"), "src")
    upto, all_ = order.rowsBetween(Window.unboundedPreceding, -1), Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    rows = rows.withColumns({
        "total": F.sum("source_size").over(all_).cast("double"),
        "all_w": F.sum("w").over(all_),
        "cap_before": F.coalesce(F.sum("cap").over(upto), F.lit(0.0)),
        "w_before": F.coalesce(F.sum("w").over(upto), F.lit(0.0)),
    })
    level = (F.col("total") - F.col("cap_before")) / (F.col("all_w") - F.col("w_before"))
    rows = rows.withColumn("level", level).withColumn("capped", F.col("cap") <= F.col("level") * F.col("w"))
    # the level of the first source that is not capped holds for all others not capped
    first = F.min(F.when(~F.col("capped"), F.struct(F.col("cap") / F.col("w"), F.col("src"), F.col("level")))).over(all_)
    rows = rows.withColumn("fill", first["level"]).withColumn("target", F.when(F.col("capped") | F.col("fill").isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), F.col("fill") * F.col("w"))))
    return rows.select("src", "source", "n_docs", "source_size", "target")


class Flight:
    """Flight phase over one group of undecided documents, a small pool at a time.

    Each move shifts the largest of the pool and spreads what balances it over the
    others, as little as possible for each; so large documents are decided first and
    what stays undecided is small."""

    def __init__(self, seed: str, decide: Callable[[object, float], None]):
        self.random, self.decide, self.live = random.Random(seed), decide, []

    def add(self, key, p: float, size: float) -> None:
        self.live.append([key, p, size])
        while len(self.live) >= POOL:
            self._move(self._balanced())

    def _balanced(self) -> list[float]:
        """A direction that changes neither the number nor the total size; three units at least."""
        sizes = [u[2] for u in self.live]
        k = max(range(len(sizes)), key=sizes.__getitem__)
        big, others = sizes[k], sizes[:k] + sizes[k + 1 :]
        m, one, two = len(others), sum(others), sum(x * x for x in others)
        det = m * two - one * one
        if det > 1e-9 * max(two, 1.0):
            alpha, beta = (two - one * big) / det, (m * big - one) / det
            rest = [-(alpha + beta * x) for x in others]
        elif big == others[0]:
            rest = [-1.0 / m] * m
        else:  # all others are equal and the largest cannot be balanced: two of them trade
            rest = [1.0, -1.0] + [0.0] * (m - 2)
            return rest[:k] + [0.0] + rest[k:]
        return rest[:k] + [1.0] + rest[k:]

    def _move(self, direction: list[float]) -> None:
        room_up = self._room(direction, 1)
        room_down = self._room(direction, -1)
        up = self.random.random() * (room_up + room_down) < room_down
        step, rest = room_up if up else -room_down, []
        for u, d in zip(self.live, direction, strict=True):
            u[1] += step * d
            if u[1] <= EDGE or u[1] >= 1 - EDGE:
                self.decide(u[0], round(u[1]))
            else:
                rest.append(u)
        self.live = rest

    def _room(self, direction: list[float], sign: int) -> float:
        return min((1 - u[1]) / (sign * d) if sign * d > 0 else u[1] / (-sign * d) for u, d in zip(self.live, direction, strict=True) if abs(d) > 1e-15)

    def close(self) -> None:
        while len(self.live) >= 3:
            self._move(self._balanced())
        for key, p, _ in self.live:
            self.decide(key, p)
        self.live = []

    def land(self) -> None:
        while len(self.live) >= 3:
            self._move(self._balanced())
        while len(self.live) == 2:
            a, b = self.live[0][2], self.live[1][2]
            self._move([b, -a] if a and b else [1.0, -1.0])
        for key, p, _ in self.live:
            self.decide(key, int(self.random.random() < p))
        self.live = []


FLOWN = "src int, block int, unit long, p double, size long, doc_id long, digest long"


def _fly(seed: int, stage: int, last: bool):
    """Over rows sorted by src and block: new p of each; numbers the rows of a block at stage 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = (pa.int32(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.int64())
        names = [x.split()[0] for x in FLOWN.split(", ")]
        common.vacate()
        now, flight, n, done = None, None, 0, []

        def finish():
            if flight:
                flight.land() if last else flight.close()

        def decide(row, p):
            done.append((*row[:3], float(p), *row[3:]))

        for batch in batches:
            for src, group, block, unit, p, size, doc_id, digest in zip(*(common.column(batch, c).to_pylist() for c in ("src", "group", "block", "unit", "p", "size", "doc_id", "digest")), strict=True):
                if (src, group) != now:
                    finish()
                    now, n = (src, group), 0
                    flight = Flight(f"{seed}:{stage}:{src}:{group}", decide)
                row = (src, block, unit if stage else n, size, doc_id, digest)
                n += 1
                if EDGE < p < 1 - EDGE:
                    flight.add(row, p, float(size))
                else:
                    decide(row, round(p))
            yield pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], k) for i, k in enumerate(kinds)], names=names)
            done.clear()
        finish()
        if done:
            yield pa.RecordBatch.from_arrays([pa.array([d[i] for d in done], k) for i, k in enumerate(kinds)], names=names)

    return run


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = 3, seed: int = 0, block_docs: int = BLOCK_DOCS) -> DataFrame:
    """doc_id, digest, size, source_size, target, copies for each row of ``docs`` (doc_id,
    text, source); digest is xxhash64 of the text.  No text leaves the first scan."""
    spark = docs.sparkSession
    parts = common.partitions(spark)
    scratch = common.Scratch(spark, "mix")
    with scratch:
        slim = scratch.write(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), size_of(F.col("text")).alias("size"), F.xxhash64("text").alias("digest")), "sizes")
        per_source = scratch.write(targets(slim.groupBy("source").agg(F.count("*").alias("n_docs"), F.sum("size").alias("source_size")), weights, most), "targets", keep=True)
        rate = F.when(F.col("source_size") > 0, F.least(F.col("target") / F.col("source_size"), F.lit(float(most)))).otherwise(0.0)
        ways = per_source.select("src", F.col("source").alias("of"), rate.alias("rate"), F.ceil(F.col("n_docs") / block_docs).cast("int").alias("blocks"))
        # sources are few: Spark broadcasts the small side by its own size check
        rows = slim.join(ways, F.col("source").eqNullSafe(F.col("of")))
        block = F.pmod(F.xxhash64("doc_id", "digest"), F.col("blocks")).cast("int")
        rows = rows.select("src", block.alias("block"), F.lit(0).cast("long").alias("unit"), (F.col("rate") - F.floor("rate")).alias("p"), "size", "doc_id", "digest").withColumn("group", F.col("block"))
        rows = rows.repartition(parts, "src", "group").sortWithinPartitions("src", "group", F.col("size").desc(), "doc_id", "digest")
        biggest = ways.agg(F.max("blocks")).first()[0] or 0
        flown = scratch.write(rows.mapInArrow(_fly(seed, 0, biggest <= 1), FLOWN), "flight-0", keep=True)
        undecided = f"p > {EDGE} and p < {1 - EDGE}"
        left, width, stage = flown.where(undecided), 1, 0
        fan = max(2, block_docs // 4)
        later = []
        while biggest > 1:
            width, stage, biggest = width * fan, stage + 1, -(-biggest // fan)
            again = left.withColumn("group", F.expr(f"block div {width}").cast("int"))
            again = again.repartition(min(parts, max(1, biggest)) if biggest == 1 else parts, "src", "group").sortWithinPartitions("src", "group", F.col("size").desc(), "block", "unit")
            moved = scratch.write(again.mapInArrow(_fly(seed, stage, biggest <= 1), FLOWN), f"flight-{stage}", keep=True)
            later.append(moved.where(f"not ({undecided})"))
            left = moved.where(undecided)
        decided = flown
        for moved in later:
            fixed = moved.select("src", "block", "unit", F.col("p").alias("late"))
            decided = decided.join(fixed, ["src", "block", "unit"], "left").withColumn("p", F.coalesce("late", "p")).drop("late")
    ways = per_source.select("src", rate.alias("rate"), "source_size", "target")
    return decided.join(ways, "src").select("doc_id", "digest", "size", "source_size", "target", (F.floor("rate") + F.round("p")).cast("int").alias("copies"))


def apply(docs: DataFrame, decisions: DataFrame) -> DataFrame:
    """``docs`` with each row as often as decided; rows of equal doc_id and text share their
    copies in order of a hash of their other columns, so reruns agree."""
    own = decisions.groupBy(F.col("doc_id").alias("id"), F.col("digest").alias("of")).agg(F.sum("copies").alias("copies"))
    rows = docs.select(F.struct("*").alias("row"), F.xxhash64("text").alias("digest"))  # helper columns can't clash with the table's
    rows = rows.join(own, F.col("row.doc_id").eqNullSafe(F.col("id")) & (F.col("digest") == F.col("of")))
    w = Window.partitionBy("id", "digest").orderBy(F.xxhash64("row"))
    n = F.count("*").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    rows = rows.withColumns({"n": n, "k": F.row_number().over(w)})
    rows = rows.withColumn("times", F.expr("cast(copies div n + if(k <= copies % n, 1, 0) as int)")).where("times > 0")
    return rows.select("row", F.explode(F.sequence(F.lit(1), F.col("times"))).alias("copy")).select("row.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = mix(common.table(spark, sf_dir, "documents"))
    return done.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))
