"""Greedy partitioners: vertex-cuts with and without shared state, greedy hybrid cut and
streaming edge-cut.

What is sequential by nature runs in batches: all members of a batch see the state of the
batch before (the periodic exchange of shared tables), and a cap keeps a batch from
flooding one shard.  State is a table of vertices, never a driver value; driver values are
the loads of p shards."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import vertex_hash, xxhash_int, xxhash_long
from . import degrees as deg
from . import packed
from .arcs import slices
from .checkpoints import cut

GAMMA = 1.5


def pick_shard(a: set, b: set, left_a: int, left_b: int, load: list[int]) -> int:
    """Sequential rule for one edge, ties to the lowest shard."""
    both = a & b
    if both:
        among = both
    elif a and b:
        among = a if left_a >= left_b else b
    else:
        among = a or b or range(len(load))
    return min(among, key=lambda s: (load[s], s))


def greedy_sequential(edges: list[tuple[int, int]], p: int) -> list[int]:
    """One stream, exact: the reference for tests and what each loader does by itself."""
    left: dict[int, int] = {}
    for s, d in edges:
        left[s], left[d] = left.get(s, 0) + 1, left.get(d, 0) + 1
    at: dict[int, set] = {}
    load, out = [0] * p, []
    for s, d in edges:
        a, b = at.setdefault(s, set()), at.setdefault(d, set())
        shard = pick_shard(a, b, left[s], left[d], load)
        a.add(shard), b.add(shard)
        load[shard] += 1
        left[s] -= 1
        left[d] -= 1
        out.append(shard)
    return out


def _greedy(src: np.ndarray, dst: np.ndarray, p: int) -> np.ndarray:
    """``greedy_sequential`` of arrays.  Shards are bits: those of each vertex, and those of each load."""
    m, k = len(src), np.empty(2 * len(src), np.int64)
    k[0::2], k[1::2] = src, dst
    order = np.argsort(k, kind="stable")
    k = k[order]
    first = np.flatnonzero(np.append(True, k[1:] != k[:-1])) if m else k
    of = np.repeat(np.arange(len(first), dtype=np.int32), np.diff(first, append=2 * m))
    at, left = np.empty(2 * m, np.int32), np.empty(2 * m, np.int32)
    at[order] = of
    left[order] = np.append(first[1:], 2 * m)[of] - np.arange(2 * m)  # edges from this one on
    more = left[0::2] >= left[1::2]
    del k, order, of, left
    held, full, bits = [0] * len(first), (1 << p) - 1, [1 << s for s in range(p)]
    load, level, low, out = dict.fromkeys(bits, 0), [full, 0], 0, []
    for i in range(0, m, 1 << 16):
        part = slice(i, i + (1 << 16))
        for s, d, mine in zip(at[0::2][part].tolist(), at[1::2][part].tolist(), more[part].tolist(), strict=True):
            a, b = held[s], held[d]
            among = a & b
            if not among:
                among = (a if mine else b) if a and b else a | b or full
            n = among.bit_count()
            if n == 1:
                bit = among
            elif n < 8:
                bit = among & -among
                rest = among ^ bit
                while rest:
                    x = rest & -rest
                    rest ^= x
                    if load[x] < load[bit]:
                        bit = x
            else:
                n = low
                while not among & level[n]:
                    n += 1
                bit = among & level[n]
                bit &= -bit
            n = load[bit]
            load[bit] = n + 1
            level[n] ^= bit
            if n + 2 > len(level):
                level.append(0)
            level[n + 1] |= bit
            if n == low and not level[n]:
                low += 1
            if not a & bit:
                held[s] = a | bit
            if not b & bit:
                held[d] = b | bit
            out.append(bit)
    shard = {bit: s for s, bit in enumerate(bits)}
    return np.fromiter(map(shard.__getitem__, out), np.int32, m)


def oblivious_cut(edges: DataFrame, p: int, loaders: int | None = None) -> DataFrame:
    """Each of ``loaders`` slices of the edges is placed by itself; memory follows the slice,
    so more edges want more loaders."""
    n = loaders or p

    def deal(batches):
        for t in slices(batches, packed.EDGES):
            graph, loader, src, dst = (t[c].to_numpy() for c in ("graph", "loader", "src", "dst"))
            graph, loader, data = zip(*((*at, packed.squeeze(src[rows], dst[rows])) for at, rows in packed.split(graph, loader)), strict=True)
            yield pa.RecordBatch.from_pydict({"graph": pa.array(graph, pa.int32()), "loader": pa.array(loader, pa.int64()), "data": pa.array(data, pa.binary())})

    def run(table: pa.Table) -> pa.Table:
        src, dst = (np.concatenate(x) for x in zip(*(packed.expand(data, "<i8", "<i8") for data in table["data"].to_pylist()), strict=True))
        key = xxhash_long(src, xxhash_long(dst))
        order = np.argsort(key, kind="stable")
        if (np.diff(key[order]) == 0).any():
            order = np.lexsort((dst, src, key))
        src, dst = src[order], dst[order]
        del key, order
        return pa.table({"graph": np.full(len(src), table["graph"][0].as_py(), np.int32), "src": src, "dst": dst, "shard": _greedy(src, dst, p)})

    sliced = packed.keyed(edges).select("graph", "src", "dst", F.pmod(F.xxhash64("src", "dst"), F.lit(n)).alias("loader")).mapInArrow(deal, "graph int, loader long, data binary")
    placed = sliced.repartition(2 * n, "graph", "loader").groupBy("graph", "loader").applyInArrow(run, "graph int, src long, dst long, shard int")
    return placed.select(*packed.keys(edges), "src", "dst", "shard")


def _begin(words: int):
    """Of all that slices ask a block: its vertices, nowhere yet, and how many edges are unplaced."""

    def run(table: pa.Table) -> pa.Table:
        asked = [packed.expand(data, "<i8", "<u4") for data in table["data"].to_pylist()]
        v, at = np.unique(np.concatenate([x for x, _ in asked]), return_inverse=True)
        left = np.bincount(at, weights=np.concatenate([n for _, n in asked])).astype(np.int64)
        graph, block = (table[c][0].as_py() for c in ("graph", "to"))
        return packed.message([(graph, -1, -1 - block, "state", block, len(v), packed.squeeze(v, left, *np.zeros((words, len(v)), np.uint64)))])

    return run


def _answer(step: int, words: int):
    """A block takes in where its vertices were put, and tells slices where they are and how many
    of their edges are unplaced."""

    def run(table: pa.Table) -> pa.Table:
        sent = {}
        for what, origin, data in zip(table["what"].to_pylist(), table["origin"].to_pylist(), table["data"].to_pylist(), strict=True):
            sent.setdefault(what, []).append((origin, data))
        graph, block = (table[c][0].as_py() for c in ("graph", "to"))
        v, left, *held = packed.expand(sent["state"][0][1], "<i8", "<i8", *["<u8"] * words)
        for _, data in sent.get("mark", ()):
            x, *new = packed.expand(data, "<i8", *["<u8"] * words)
            at = np.searchsorted(v, x)
            for mine, more in zip(held, new, strict=True):
                mine[at] |= more
        out, placed = [], np.zeros(len(v), np.int64)
        for origin, data in sent.get("ask", ()):
            x, n = packed.expand(data, "<i8", "<u4")
            at = np.searchsorted(v, x)
            placed[at] += n
            out.append((graph, step, origin, "answer", block, len(x), packed.squeeze(left[at], *[w[at] for w in held])))
        return packed.message([*out, (graph, step, -1 - block, "state", block, len(v), packed.squeeze(v, left - placed, *held))])

    return run


def _place(step: int, p: int, words: int, blocks: int, load: dict[int, list[float]]):
    """A slice puts its edges of a batch by the rule of ``pick_shard``.

    Loads are stale within a batch: a noise of one batch's share spreads it over shards that it
    would make equal."""

    def run(table: pa.Table) -> pa.Table:
        graph = table["graph"][0].as_py()
        return packed.message((graph, *x) for x in rows(table, load[graph]))

    def rows(table, load):
        to = table["to"][0].as_py()
        if to < 0:
            yield step, -1 - to, "state", -1 - to, table["n"][0].as_py(), table["data"][0].as_py()
            return
        told = {}
        for what, origin, data in zip(table["what"].to_pylist(), table["origin"].to_pylist(), table["data"].to_pylist(), strict=True):
            told[what, origin] = data
        v, src, dst = packed.expand(told.pop(("edges", to)), "<i8", "<u4", "<u4")
        left, *held = (np.concatenate(x) for x in zip(*(packed.expand(told[k], "<i8", *["<u8"] * words) for k in sorted(told)), strict=True))
        held, mix = np.stack(held, axis=1), xxhash_long(v[dst], xxhash_long(v[src]))
        shard = np.concatenate([pick(held[s], held[d], left[s] >= left[d], m, load) for s, d, m in zip(*(np.array_split(x, -(-len(src) // 16384)) for x in (src, dst, mix)), strict=True)])
        seen = np.zeros((len(v), 64 * words), np.uint8)
        for x in (src, dst):
            seen.reshape(-1)[x.astype(np.int64) * (64 * words) + shard] = 1
        new = np.packbits(seen, axis=1, bitorder="little").view("<u8")
        changed = (new & ~held).any(axis=1)
        for b, i, j in packed.bounds(v, blocks):
            k = np.flatnonzero(changed[i:j]) + i
            if len(k):
                yield step, b, "mark", to, len(k), packed.squeeze(v[k], *new[k].T)
        yield step, to, "load", to, p, np.bincount(shard, minlength=p).astype("<i8").tobytes()
        yield step, to, "placed", to, len(src), packed.squeeze(v, src, dst, shard.astype(np.int32))

    def pick(a, b, mine, mix, load):
        both = a & b
        has_a, has_b = a.any(axis=1), b.any(axis=1)
        either = np.where((has_a & has_b)[:, None], np.where(mine[:, None], a, b), a | b)
        among = np.where(both.any(axis=1)[:, None], both, either)
        bits = np.unpackbits(np.ascontiguousarray(among).view(np.uint8), axis=1, bitorder="little")
        bits[~(has_a | has_b), :p] = 1
        at = np.flatnonzero(bits.view(bool))
        row = at // (64 * words)
        at -= row * (64 * words)
        noise = (xxhash_int(at, mix[row]) & np.uint64((1 << 20) - 1)) / float(1 << 20)
        cost = np.array(load)[at] + noise
        best = np.minimum.reduceat(cost, np.flatnonzero(np.diff(row, prepend=-1)))
        hit = np.flatnonzero(cost == best[row])[::-1]
        shard = np.empty(len(a), np.int64)
        shard[row[hit]] = at[hit]  # backwards: ties to the lowest
        return shard

    return run


def _placed(batches):
    for b in batches:
        for graph, data in zip(b["graph"].to_pylist(), b["data"], strict=True):
            v, src, dst, shard = packed.expand(data.as_py(), "<i8", "<u4", "<u4", "<i4")
            yield from packed.rows_of({"graph": np.full(len(src), graph, np.int32), "src": v[src], "dst": v[dst], "shard": shard})


def coordinated_cut(edges: DataFrame, p: int, batches: int = 16) -> DataFrame:
    """Batches share one table of where vertices are, in blocks; within a batch ties fall by a hash.

    Slices of the edges ask the blocks about the vertices of a batch and tell them where these were
    put: edges stay in their slices."""
    order = F.pmod(F.xxhash64("src", "dst"), F.lit(batches)).cast("int")
    words, blocks = -(-p // 64), 2 * edges.sparkSession.sparkContext.defaultParallelism
    asked = cut(packed.keyed(edges).select("graph", "src", "dst", order.alias("batch")).mapInArrow(packed.ask(blocks), packed.MESSAGE))
    found = asked.where("what = 'edges'").groupBy("graph", "step").agg(F.sum("n").alias("n")).collect()  # a row a batch
    load = {r["graph"]: [0] * p for r in found}
    share = {k: max(1.0, sum(r["n"] for r in found if r["graph"] == k) / (batches * p)) for k in load}
    last = cut(packed.meet(asked.where("what = 'ask'"), 2 * blocks).applyInArrow(_begin(words), packed.MESSAGE)).withColumn("to", F.col("origin"))
    out = asked.limit(0)
    for b in sorted({r["step"] for r in found}):
        now = asked.where(F.col("step") == b)
        told = packed.meet(now.where("what = 'ask'").union(last.where("what in ('state', 'mark')")), 2 * blocks).applyInArrow(_answer(b, words), packed.MESSAGE)
        stale = {k: [x / share[k] for x in load[k]] for k in load}
        last = cut(packed.meet(now.where("what = 'edges'").union(told), 2 * blocks).applyInArrow(_place(b, p, words, blocks, stale), packed.MESSAGE))
        for r in last.where("what = 'load'").select("graph", "data").collect():  # p numbers a slice
            load[r["graph"]] = [x + y for x, y in zip(load[r["graph"]], np.frombuffer(r["data"], "<i8").tolist(), strict=True)]
        out = out.union(last.where("what = 'placed'"))
    return out.select("graph", "data").mapInArrow(_placed, "graph int, src long, dst long, shard int").select(*packed.keys(edges), "src", "dst", "shard")


def marginal_cost(x: float, n_edges: int, n_vertices: int, p: int) -> float:
    return n_edges * p ** (GAMMA - 1) / max(1, n_vertices) ** GAMMA * GAMMA * max(0.0, x) ** (GAMMA - 1)


def greedy_assignment(edges: DataFrame, candidates: DataFrame, p: int, batches: int = 16, cap: float = 1.1, sides: str = "in", balance: str = "both") -> DataFrame:
    """v, shard of the vertices ``candidates`` (id), placed near their neighbours.

    A vertex goes to the shard of most neighbours less the marginal cost of what the shard
    holds.  Candidate shards are those with neighbours and the cheapest one."""
    own, edges, candidates = packed.keys(edges), packed.keyed(edges), packed.keyed(candidates)
    ends = edges.select("graph", F.explode(F.array("src", "dst")).alias("v")).distinct()
    n_edges, n_vertices = ({r["graph"]: r["count"] for r in x.groupBy("graph").count().collect()} for x in (edges, ends))  # a row a graph
    # dst is the vertex that is placed
    near = edges.select("graph", "src", "dst")
    if sides == "both":
        near = near.union(edges.select("graph", F.col("dst").alias("src"), F.col("src").alias("dst")))
    batch = lambda v: F.pmod(F.xxhash64(v), F.lit(batches)).cast("int")
    size = near.groupBy("graph", F.col("dst").alias("v")).agg(F.count("*").alias("deg"))
    todo = candidates.select("graph", F.col("id").alias("v"), batch("id").alias("batch")).join(size, ["graph", "v"], "left")
    todo = cut(todo.select("graph", "v", "batch", F.coalesce("deg", F.lit(0)).alias("deg")))
    near = packed.pack(near.withColumn("step", batch("dst")))
    sizes = {(r["graph"], r["batch"]): r["n"] for r in todo.groupBy("graph", "batch").agg(F.count("*").alias("n")).collect()}  # a row a batch
    graphs = range(1 + max((k for k, _ in sizes), default=0))
    done = todo.select("graph", "v", F.lit(0).alias("shard")).limit(0)
    vs, es = ([[0.0] * p for _ in graphs] for _ in "ve")
    by_graph = lambda rows: F.get(F.array(*[F.array(*map(F.lit, x)) if isinstance(x, list) else F.lit(x) for x in rows]), F.col("graph"))
    for b in sorted({b for _, b in sizes}):
        price, room = [], []
        for k in graphs:
            e, n = n_edges.get(k, 0), n_vertices.get(k, 0)
            x = [(v + n / max(1, e) * w) / 2 if balance == "both" else v for v, w in zip(vs[k], es[k], strict=True)]
            price.append([float(marginal_cost(y, e, n, p)) for y in x])
            room.append(max(1, math.ceil(cap * sizes.get((k, b), 0) / p)))
        cheapest = [min(range(p), key=lambda s: (x[s], s)) for x in price]  # noqa: B023
        # vertices without placed neighbours are dealt round the shards by a hash
        spread = vertex_hash(F.col("v"), p)
        score = F.struct((F.col("n") - F.get(by_graph(price), F.col("shard"))).alias("score"), (-F.col("shard")).alias("low"))
        options = todo.where(F.col("batch") == b).select("graph", "v", by_graph(cheapest).alias("shard"), F.lit(0).cast("long").alias("n"), "deg")
        if any(map(any, vs)):
            met = packed.unpack(near.where(F.col("step") == b)).join(done.select("graph", F.col("v").alias("src"), "shard"), ["graph", "src"])
            met = met.groupBy("graph", F.col("dst").alias("v"), "shard").agg(F.count("*").alias("n"))
            options = options.union(met.select("graph", "v", "shard", "n", F.lit(None).cast("long")))
        best = options.groupBy("graph", "v").agg(F.max(score).alias("best"), F.max("n").alias("met"), F.max("deg").alias("deg")).where("deg is not null")
        best = best.select("graph", "v", "deg", F.when(F.col("met") > 0, -F.col("best.low")).otherwise(spread).cast("int").alias("shard"), F.col("best.score").alias("score"))
        rank = F.row_number().over(Window.partitionBy("graph", "shard").orderBy(F.desc("score"), "v"))
        fill = cut(best.withColumn("shard", F.when(rank <= by_graph(room), F.col("shard")).otherwise(spread)).select("graph", "v", "shard", "deg"))
        for r in fill.groupBy("graph", "shard").agg(F.count("*").alias("n"), F.sum("deg").alias("e")).collect():  # p rows a graph
            vs[r["graph"]][r["shard"]] += r["n"]
            es[r["graph"]][r["shard"]] += r["e"]
        done = done.union(fill.select("graph", "v", "shard"))
    return done.select(*own, "v", "shard")


def greedy_hybrid(edges: DataFrame, p: int, theta: int | None = None, batches: int = 16) -> tuple[DataFrame, DataFrame]:
    """Placement and masters (v, shard of low vertices; others are elected by hash).

    Low vertices with their in-edges go where their neighbours are; in-edges of high ones to
    where their source was put."""
    theta = deg.default_theta(p) if theta is None else theta
    classes = cut(deg.classify(edges, theta))
    keys = packed.keys(edges)
    high = classes.where("high").select(*keys, F.col("id").alias("dst"), "high")
    high = F.broadcast(high) if high.count() <= deg.BROADCAST else high
    marked = edges.join(high, [*keys, "dst"], "left").select(*keys, "src", "dst", F.coalesce("high", F.lit(False)).alias("high"))
    at = greedy_assignment(packed.keep(marked.where("not high")), classes.where("not high").select(*keys, "id"), p, batches)
    # in-edges of low vertices ask where their target is, all others where their source is
    rows = marked.select(*keys, "src", "dst", F.when(F.col("high"), F.col("src")).otherwise(F.col("dst")).alias("v")).join(at, [*keys, "v"], "left")
    return rows.select(*keys, "src", "dst", F.coalesce("shard", vertex_hash(F.col("src"), p)).cast("int").alias("shard")), at


def greedy_hybrid_cut(edges: DataFrame, p: int, theta: int | None = None, batches: int = 16) -> DataFrame:
    return greedy_hybrid(edges, p, theta, batches)[0]


def streaming_edge(edges: DataFrame, p: int, batches: int = 16) -> tuple[DataFrame, DataFrame]:
    """All vertices, neighbours over both directions, balance by vertices alone; placement and masters."""
    at = greedy_assignment(edges, deg.vertices(edges), p, batches, sides="both", balance="vertex")
    return edges.join(at.select(F.col("v").alias("dst"), "shard"), "dst").select("src", "dst", "shard"), at


def streaming_edge_cut(edges: DataFrame, p: int, batches: int = 16) -> DataFrame:
    return streaming_edge(edges, p, batches)[0]


CUTS = {"oblivious": oblivious_cut, "coordinated": coordinated_cut, "greedy_hybrid": greedy_hybrid_cut, "stream_edge": streaming_edge_cut}
#: Cuts that put vertices somewhere themselves, so that masters are not elected by hash.
ELECT = {"greedy_hybrid": greedy_hybrid, "stream_edge": streaming_edge}
