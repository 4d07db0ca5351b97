"""Threshold sweeps of generated graphs skewed both ways, without a table of their edges.

A graph is the union of one ``zipf_generated`` skewed by in-degree and one by out-degree, for
all pairs of exponents.  As in ``arcs``, other ends are arcs of a ring that is split into blocks.
Under the hybrid cut a vertex stands at its home, where it is high at the homes of its
in-neighbours, and at the homes of its low out-neighbours.  Four steps group by block:

* ``meet`` counts how often a vertex is an other end, and finds the edges that both graphs hold;
* ``classify`` knows the in-degrees of all pairs then, and sends arcs of in-edges with the
  thresholds that find their vertex low;
* ``answer`` tells the vertices of arcs of out-edges at which shards they meet low ones;
* ``count`` counts replicas for all pairs, thresholds and numbers of shards.

What is held grows with a block, what travels with vertices, the time with edges."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import spread
from ..sources.graphs import STEP, power_law
from .arcs import PIECE, SLICE, Ring, by_block, grouped, runs, slices
from .checkpoints import cut

#: Places of a block; pieces that are answered at once.
BLOCK, PIECES = 1 << 13, 1 << 15
OWN = np.dtype([("at", "<u4"), ("start", "<i8"), ("deg", "<i8")])
HIT = np.dtype([("at", "<u4"), ("into", "u1"), ("away", "u1")])
ARC = np.dtype([("start", "<u4"), ("n", "<u4"), ("home", "u1"), ("low", "<u8")])
TOLD = np.dtype([("at", "<u4"), ("law", "u1"), ("home", "u1"), ("low", "<u8")])
SENT = "block long, what string, law int, data binary"


def _table(rows: Iterable[tuple]) -> pa.Table:
    block, what, law, data = zip(*rows, strict=True)
    return pa.table({"block": pa.array(block, pa.int64()), "what": what, "law": pa.array(law, pa.int32()), "data": pa.array(data, pa.binary())})


def _words(low: np.ndarray) -> np.ndarray:
    """Bytes by exponent and vertex as one word a vertex."""
    out = np.zeros((low.shape[1], 8), np.uint8)
    out[:, : len(low)] = low.T
    return out.view("<u8")[:, 0]


class Block:
    """What was sent to a block, and its vertices in the order of places."""

    def __init__(self, ring: Ring, table: pa.Table):
        self.number, self.sent = table["block"][0].as_py(), {}
        for what, law, data in zip(table["what"].to_pylist(), table["law"].to_pylist(), table["data"].to_pylist(), strict=True):
            self.sent.setdefault((what, law), []).append(data)
        self.v = ring.vertex(np.arange(self.number * ring.block, min(ring.n, (self.number + 1) * ring.block)))
        self.n = len(self.v)

    def get(self, what: str, dtype, law: int = 0, shape: tuple = (-1,)) -> np.ndarray:
        return np.frombuffer(b"".join(self.sent.get((what, law), ())), dtype).reshape(shape)

    def own(self, law: int) -> tuple[np.ndarray, np.ndarray]:
        """Where the dealing of its vertices begins, and their degrees."""
        x = self.get("own", OWN, law)
        x = x[np.argsort(x["at"])]
        return x["start"], x["deg"]


class Sweep:
    """Laws 0 to m - 1 are the exponents of in-degrees, m to 2m - 1 those of out-degrees."""

    def __init__(self, n: int, alphas: Iterable[float], thetas: Iterable[int], ps: Iterable[int], block: int = BLOCK):
        self.ring, self.alphas, self.thetas, self.ps = Ring(n, block), [*alphas], [*thetas], [*ps]
        self.m, self.q = len(self.alphas), math.lcm(*self.ps)
        if self.m > 8 or len(self.thetas) > 8 or self.q > 256:
            raise ValueError("at most 8 exponents, 8 thresholds and shards that divide 256 or less")

    def home(self, v: np.ndarray) -> np.ndarray:
        """Its remainders are the shards for each of ``ps``."""
        return (spread(v) % self.q).astype(np.uint8)

    def send(self, what: str, law: int, block: np.ndarray, x: np.ndarray) -> Iterator[tuple]:
        return ((b, what, law, data) for b, data in enumerate(grouped(block, x, self.ring.blocks)) if data)

    def deal(self, own: Iterable[int], pieces: Iterable[int]) -> Callable:
        """Of vertices (law, id, start, deg): themselves, for laws of ``own``, and the pieces of
        their arcs, for laws of ``pieces``."""
        ring = self.ring

        def run(batches):
            for table in slices(batches):
                laws = table["law"].to_numpy()
                for law in np.unique(laws):
                    part, rows = laws == law, []
                    v, start, degree = (table[c].to_numpy()[part] for c in ("id", "start", "deg"))
                    if law in own:
                        place, x = ring.place(v), np.empty(len(v), OWN)
                        x["at"], x["start"], x["deg"] = place % ring.block, start, degree
                        rows += self.send("own", law, place // ring.block, x)
                    if law in pieces:
                        index, at, length, left = ring.arcs(v, start, degree)
                        piece, first, n = by_block(at, length, ring.block)
                        i, x = index[piece], np.empty(len(piece), PIECE)
                        x["start"], x["n"], x["id"], x["high"] = first % ring.block, n, v[i], left[i] > max(self.thetas)
                        rows += self.send("piece", law, first // ring.block, x)
                    if rows:
                        yield from _table(rows).to_batches()

        return run

    def meet(self, table: pa.Table) -> pa.Table:
        ring, m, b = self.ring, self.m, Block(self.ring, table)
        arcs, covered, hits = [], np.zeros((2 * m, b.n), "<u4"), [np.empty(0, HIT)]
        blocks = [np.empty(0, np.int64)]
        for law in range(m, 2 * m):
            start, degree = b.own(law)
            first = ring.place((start + STEP) % ring.n)
            arcs.append((first, first // ring.size, np.minimum(degree, ring.size)))
        for law in range(2 * m):
            x = b.get("piece", PIECE, law)
            begin, n = x["start"].astype(np.int64), x["n"].astype(np.int64)
            covered[law] = np.cumsum(np.bincount(begin, minlength=b.n + 1) - np.bincount(begin + n, minlength=b.n + 1))[: b.n]
            if law >= m:
                continue
            some = ~x["high"]  # the others are high at all thresholds, whatever both graphs hold
            place = ring.place(x["id"][some])
            on = place // ring.size
            for i, s in runs(begin[some], n[some]):
                at = place[i]
                for k, (first, which, length) in enumerate(arcs):
                    ahead = at - first[s]
                    both = at[(on[i] == which[s]) & (np.where(ahead < 0, ahead + ring.size, ahead) < length[s])]
                    x = np.empty(len(both), HIT)
                    x["at"], x["into"], x["away"] = both % ring.block, law, k
                    hits.append(x)
                    blocks.append(both // ring.block)
        return _table([(b.number, "covered", 0, covered.tobytes()), *self.send("hit", 0, np.concatenate(blocks), np.concatenate(hits))])

    def classify(self, table: pa.Table) -> pa.Table:
        ring, m, b = self.ring, self.m, Block(self.ring, table)
        covered, hit = b.get("covered", "<u4", 0, (2 * m, b.n)).astype(np.int64), b.get("hit", HIT)
        left, near, arcs = np.zeros((2 * m, b.n), np.int64), np.zeros((m, b.n, self.q), np.uint8), []
        for law in range(2 * m):
            index, at, length, left[law] = ring.arcs(b.v, *b.own(law))
            if law < m:
                for piece, place in runs(at, length):
                    near[law, index[piece], self.home(ring.vertex(place))] = 1
                arcs.append((index, at, length))
        both = np.zeros((m, m, b.n), np.int64)
        np.add.at(both, (hit["into"], hit["away"], hit["at"]), 1)
        degree, low = left[:m, None] + covered[None, m:] - both, np.zeros((m, m, b.n), np.uint8)
        for k, theta in enumerate(self.thetas):
            low |= (degree <= theta).astype(np.uint8) << k
        any_edge = (left > 0) | (covered > 0)
        rows = [(b.number, "low", 0, low.tobytes()), (b.number, "any", 0, any_edge.tobytes()), (b.number, "near", 0, np.packbits(near).tobytes())]
        homes = self.home(b.v)
        for law, (index, at, length) in enumerate(arcs):
            word = _words(low[law])
            piece, first, n = by_block(at, length, ring.block)
            i = index[piece]
            told = word[i] > 0
            i, first, n = i[told], first[told], n[told]
            x = np.empty(len(i), ARC)
            x["start"], x["n"], x["home"], x["low"] = first % ring.block, n, homes[i], word[i]
            rows += self.send("arc", law, first // ring.block, x)
        return _table(rows)

    def answer(self, table: pa.Table) -> pa.Table:
        ring, m, q, b = self.ring, self.m, self.q, Block(self.ring, table)
        low, homes = b.get("low", np.uint8, 0, (m, m, b.n)), self.home(b.v).astype(np.int64)
        near, out, blocks = np.zeros((m, b.n * q), np.uint8), [np.empty(0, TOLD)], [np.empty(0, np.int64)]
        for law in range(m):
            word, pieces = _words(low[:, law]), b.get("piece", PIECE, m + law)
            for begin in range(0, len(pieces), PIECES):
                x = pieces[begin : begin + PIECES]
                far, told = self.home(x["id"]), np.zeros(len(x) * q, np.uint64)
                for i, t in runs(x["start"].astype(np.int64), x["n"].astype(np.int64)):
                    near[law, t * q + far[i]] = 1
                    np.bitwise_or.at(told, i * q + homes[t], word[t])
                at = np.flatnonzero(told)
                place, y = ring.place(x["id"])[at // q], np.empty(len(at), TOLD)
                y["at"], y["law"], y["home"], y["low"] = place % ring.block, law, at % q, told[at]
                out.append(y)
                blocks.append(place // ring.block)
        return _table([(b.number, "far", 0, np.packbits(near).tobytes()), *self.send("told", 0, np.concatenate(blocks), np.concatenate(out))])

    def count(self, table: pa.Table) -> pa.Table:
        m, q, b = self.m, self.q, Block(self.ring, table)
        low, any_edge = b.get("low", np.uint8, 0, (m, m, b.n)), b.get("any", bool, 0, (2 * m, b.n))
        near, far = (np.unpackbits(b.get(c, np.uint8), count=m * b.n * q).reshape(m, b.n, q) for c in ("near", "far"))
        into, away = np.zeros((m, b.n * q), np.uint64), np.zeros(m * b.n * q, np.uint64)
        for law in range(m):
            x = b.get("arc", ARC, law)
            for i, s in runs(x["start"].astype(np.int64), x["n"].astype(np.int64)):
                np.bitwise_or.at(into[law], s * q + x["home"][i], x["low"][i])
        x = b.get("told", TOLD)
        np.bitwise_or.at(away, (x["law"].astype(np.int64) * b.n + x["at"]) * q + x["home"], x["low"])
        into, away = (x.view(np.uint8).reshape(m, b.n, q, 8) for x in (into, away))
        out, every, homes = [], np.arange(b.n), self.home(b.v)
        for i, a_in in enumerate(self.alphas):
            for j, a_out in enumerate(self.alphas):
                held = into[i, :, :, j] | away[j, :, :, i] | (near[i] | far[j]) * ~low[i, j][:, None]
                held[every, homes] = 255
                held[~(any_edge[i] | any_edge[m + j])] = 0
                for p in self.ps:
                    shards = np.bitwise_or.reduce(held.reshape(b.n, q // p, p), axis=1)
                    out += [(a_in, a_out, p, theta, np.count_nonzero(shards & np.uint8(1 << k))) for k, theta in enumerate(self.thetas)]
        types = (pa.float64(), pa.float64(), pa.int32(), pa.int32(), pa.int64())
        return pa.table([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names=["a_in", "a_out", "p", "theta", "replicas"])


def theta_sweeps(spark: SparkSession, n: int, alphas: Iterable[float], thetas: Iterable[int], ps: Iterable[int], block: int = BLOCK) -> DataFrame:
    """a_in, a_out, p, theta, replicas: hybrid cuts of ``zipf2_generated`` for all pairs of exponents."""
    w = Sweep(n, alphas, thetas, ps, block)
    into, away = range(w.m), range(w.m, 2 * w.m)

    def dealt(own, pieces):
        laws, out = sorted({*own, *pieces}), None
        parts = max(-(-spark.sparkContext.defaultParallelism // len(laws)), -(-n // SLICE))
        for law in laws:
            t = power_law(spark, n, w.alphas[law % w.m], 42 if law < w.m else 52, parts).select(F.lit(law).alias("law"), "id", "start", "deg")
            out = t if out is None else out.union(t)
        return out.mapInArrow(w.deal(own, pieces), SENT)

    def step(sent, f, schema=SENT):
        return sent.groupBy("block").applyInArrow(lambda t: f(t), schema)  # Spark counts the self of a method as the key

    met = cut(step(dealt(away, [*into, *away]), w.meet))
    classes = cut(step(dealt([*into, *away], ()).union(met), w.classify))
    told = step(dealt((), away).union(classes.where("what = 'low'")), w.answer)
    per = step(classes.union(told), w.count, "a_in double, a_out double, p int, theta int, replicas long")
    return per.groupBy("a_in", "a_out", "p", "theta").agg(F.sum("replicas").alias("replicas"))
