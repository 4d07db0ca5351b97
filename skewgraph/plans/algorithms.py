"""Vertex programs: PageRank, shortest paths, components, diameter, colouring, factorisation."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import degrees as deg
from ..operators.checkpoints import cut
from . import engine as eng

UNIT = 1_000_000_000
LONG = "long"


def out_degrees(edges: DataFrame) -> DataFrame:
    rows = deg.vertices(edges).join(deg.degrees(edges, "out"), "id", "left")
    return rows.select("id", F.coalesce("deg", F.lit(0)).cast(LONG).alias("outdeg"))


def pagerank_program(fixed: bool) -> eng.Program:
    """0.15 + 0.85 * sum of rank / out-degree, unnormalised; ``fixed``: in integers of 1e-9,
    so that sums do not depend on their order."""
    if fixed:
        take = lambda old, acc: F.lit(UNIT * 15 // 100).cast(LONG) + F.expr("coalesce(acc, 0L) * 85 div 100")
        return eng.Program("in", "out", lambda: F.expr("value div outdeg"), F.sum, F.sum, take)
    return eng.Program("in", "out", lambda: F.col("value") / F.col("outdeg"), F.sum, F.sum, lambda old, acc: 0.15 + 0.85 * F.coalesce(acc, F.lit(0.0)))


def pagerank(edges: DataFrame, iters: int = 10, engine: str = "adaptive", p: int = 48, theta: int | None = None, fixed: bool = True, placement: DataFrame | None = None, masters: DataFrame | None = None) -> DataFrame:
    with eng.reused(edges) as kept:
        state = out_degrees(kept).withColumn("value", F.lit(UNIT).cast(LONG) if fixed else F.lit(1.0))
        found = eng.run(kept, pagerank_program(fixed), state, iters, engine, p, theta, placement, masters)
    return found.vertices.select("id", F.col("value").alias("rank"))


def pagerank_tol(edges: DataFrame, tol: float = 1e-3, limit: int = 100, engine: str = "adaptive", p: int = 48) -> tuple[DataFrame, list[float]]:
    """Synchronous, until the largest change is under ``tol`` (the aggregator); the changes a round."""
    with eng.reused(edges) as kept:
        state = out_degrees(kept).withColumn("value", F.lit(1.0))
        found = eng.run_until(kept, pagerank_program(False), state, F.max(F.abs(F.col("value") - F.col("old"))), lambda h: (h[-1] or 0.0) < tol, limit, engine, p)
    return found.vertices.select("id", F.col("value").alias("rank")), [x or 0.0 for x in found.history]


def pagerank_delta(edges: DataFrame, tol: float = 1e-4, limit: int = 200) -> tuple[DataFrame, list[int]]:
    """Dynamic: only vertices with a residual over ``tol`` push it to their out-neighbours; the
    sequence is not the synchronous one, the fixed point is."""
    lines = cut(edges)
    state = cut(out_degrees(edges).select("id", "outdeg", F.lit(0.0).alias("rank"), F.lit(0.15).alias("rest")))
    history = []
    for _ in range(limit):
        live = state.where(F.col("rest") > tol)
        n = live.count()
        history.append(n)
        if not n:
            break
        sent = live.where("outdeg > 0").select(F.col("id").alias("src"), (0.85 * F.col("rest") / F.col("outdeg")).alias("x"))
        got = lines.join(sent, "src").groupBy(F.col("dst").alias("id")).agg(F.sum("x").alias("x"))
        kept = F.when(F.col("rest") > tol, 0.0).otherwise(F.col("rest"))
        gain = F.when(F.col("rest") > tol, F.col("rest")).otherwise(0.0)
        state = cut(state.join(got, "id", "left").select("id", "outdeg", (F.col("rank") + gain).alias("rank"), (kept + F.coalesce("x", F.lit(0.0))).alias("rest")))
    return state.select("id", "rank"), history


def sssp(edges: DataFrame, source: int, weight: str | None = None, **engine) -> eng.Result:
    """id, value: length of the shortest path from ``source`` (null where none)."""
    far = lambda: F.col("value") + (F.col(weight) if weight else F.lit(1))
    program = eng.Program("in", "out", far, F.min, F.min, lambda old, acc: F.least(old, acc))
    with eng.reused(edges) as kept:
        state = deg.vertices(kept).select("id", F.when(F.col("id") == source, F.lit(0)).cast(LONG).alias("value"))
        return eng.run_dynamic(kept, program, state, state.where(F.col("id") == source), **engine)


def components_label(edges: DataFrame, **engine) -> eng.Result:
    """id, value: least id of the weakly connected component; a vertex gathers nothing and
    scatters its label over all its edges."""
    program = eng.Program("none", "all", lambda: F.col("value"), F.min, F.min, lambda old, acc: F.least(old, acc))
    with eng.reused(edges) as kept:
        state = deg.vertices(kept).select("id", F.col("id").alias("value"))
        return eng.run_dynamic(kept, program, state, state.select("id"), **engine)


def components_jump(edges: DataFrame) -> eng.Result:
    """Same result by hooking and pointer jumping: rounds grow with the logarithm of paths."""
    both = cut(edges.union(edges.select("dst", "src")).distinct())
    state, history = cut(deg.vertices(edges).select("id", F.col("id").alias("value"))), []
    while True:
        near = both.join(state.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.min("value").alias("m"))
        # a vertex takes its neighbourhood's least label; the label's holder takes it too
        met = state.join(near, "id", "left").select("id", "value", F.least("value", "m").alias("m"))
        hook = met.groupBy(F.col("value").alias("id")).agg(F.min("m").alias("h"))
        met = met.join(hook, "id", "left").select("id", F.least("m", "h").alias("value"))
        up = met.select(F.col("id").alias("value"), F.col("value").alias("up"))
        new = cut(met.join(up, "value", "left").select("id", F.least("value", "up").alias("value")))
        moved = new.join(state.withColumnRenamed("value", "old"), "id").where("value <> old").count()
        history.append(moved)
        state = new
        if not moved:
            return eng.Result(state, history)


def sketch_program(sketches: int) -> eng.Program:
    """A vertex ORs its bit sketches (an array of longs) with those of its out-neighbours."""
    each = lambda c: F.array(*[F.bit_or(F.get(c, k)) for k in range(sketches)])
    either = lambda a, b: F.zip_with(a, b, lambda x, y: x.bitwiseOR(y))
    take = lambda old, acc: F.when(acc.isNull(), old).otherwise(either(old, acc))
    return eng.Program("out", "none", lambda: F.col("value"), each, each, take, either)


def diameter(edges: DataFrame, sketches: int = 32, seed: int = 42, limit: int = 64, eps: float = 1e-3, **engine) -> list[tuple[int, float]]:
    """(hops, estimated pairs within them) from bit sketches, until growth is under ``eps``."""
    bit = lambda k: F.call_function("shiftleft", F.lit(1).cast(LONG), F.least(F.lit(61), F.floor(-F.log2((F.pmod(F.xxhash64("id", F.lit(seed + k)), F.lit(1 << 40)) + 1) / float(1 << 40)))).cast("int"))
    # the lowest zero of a sketch
    zero = lambda x: F.bit_count(x.bitwiseXOR(x + 1)) - 1
    mean = F.aggregate(F.transform("value", zero), F.lit(0), lambda a, x: a + x) / float(sketches)
    total = F.sum(F.pow(F.lit(2.0), mean) / 0.77351)
    with eng.reused(edges) as kept:
        state = deg.vertices(kept).select("id", F.array(*[bit(k) for k in range(sketches)]).alias("value"))
        first = state.agg(total).first()[0] or 0.0
        still = lambda h: (h[-1] or 0.0) <= (h[-2] if len(h) > 1 else first) * (1 + eps)
        found = eng.run_until(kept, sketch_program(sketches), state, total, lambda h: not h[-1] or still(h), limit, **engine)
    return list(enumerate([first, *(x or 0.0 for x in found.history)]))


#: Sources whose searches run together, as bits of a row a vertex; edges of a step.
SOURCES, STEP = 4096, 1 << 16


def bfs_pairs(edges: DataFrame, limit: int = 64) -> list[tuple[int, int]]:
    """Exact (hops, pairs within them); for graphs whose edges fit a task.

    A task searches from one block of sources at once: a vertex has a bit for each source that
    reaches it, and a hop ORs rows along all edges.  Pairs are counted, never held as rows."""
    ids = cut(deg.vertices(edges).select("id", (F.row_number().over(Window.orderBy("id")) - 1).alias("k")))
    n = ids.count()
    blocks = -(-n // SOURCES)
    if not n:
        return [(0, 0)]
    lines = edges.join(ids.toDF("src", "a"), "src").join(ids.toDF("dst", "b"), "dst").select(F.col("a").cast("int").alias("a"), F.col("b").cast("int").alias("b"))
    size, step = SOURCES, STEP

    def search(batches):
        parts = [(x["block"].to_numpy(), x["a"].to_numpy(), x["b"].to_numpy()) for x in batches if x.num_rows]
        if not parts:
            return
        block, a, b = map(np.concatenate, zip(*parts, strict=True))
        parts.clear()
        for k in np.unique(block):
            mine = block == k
            order = np.argsort(b[mine], kind="stable")
            src, dst = a[mine][order], b[mine][order]
            lo, width = int(k) * size, -(-min(size, n - int(k) * size) // 64)
            own = np.arange(min(size, n - lo))
            seen = np.zeros((n, width), np.uint64)
            seen[lo + own, own // 64] = np.uint64(1) << (own % 64).astype(np.uint64)
            curve = [len(own)]
            for _ in range(limit + 1):
                new = seen.copy()
                for at in range(0, len(src), step):
                    to = dst[at : at + step]
                    first = np.flatnonzero(np.r_[True, to[1:] != to[:-1]])
                    new[to[first]] |= np.bitwise_or.reduceat(seen[src[at : at + step]], first, axis=0)
                found = int(np.bitwise_count(new).sum(dtype=np.int64))
                if found == curve[-1]:
                    break
                seen = new
                curve.append(found)
            yield pa.RecordBatch.from_arrays([pa.array([int(k)] * len(curve)), pa.array(range(len(curve))), pa.array(curve)], names=["block", "hop", "n"])

    each = lines.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).repartitionById(blocks, F.col("block"))
    curves = {}
    for r in each.mapInArrow(search, "block long, hop long, n long").collect():  # a row a block and hop
        curves.setdefault(r["block"], {})[r["hop"]] = r["n"]
    top = min(limit, max(max(c) for c in curves.values()))
    return [(hop, sum(c[min(hop, max(c))] for c in curves.values())) for hop in range(top + 1)]


def both_ways(edges: DataFrame) -> DataFrame:
    """Each different pair of ends in both directions, without loops; ``edges`` is read once."""
    turn = F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return edges.where("src <> dst").select(F.explode(turn).alias("e")).select("e.src", "e.dst").distinct()


def coloring(edges: DataFrame, limit: int = 1000) -> tuple[DataFrame, list[int]]:
    """Asynchronous colouring by priority: a vertex takes the least colour that no neighbour
    has once all neighbours of higher priority (degree, then hash, then id) have theirs.

    Those of lower priority wait for it, so colours travel from higher to lower ones only,
    once an edge; a round reads vertices without a colour and the colours of the round before."""
    both = cut(both_ways(edges))
    rank = lambda c: F.struct("deg", F.xxhash64(c), F.col(c))
    ranks = cut(both.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("deg")).select("id", rank("id").alias("rank")))
    ends = both.join(ranks.toDF("src", "a"), "src").join(ranks.toDF("dst", "b"), "dst").where("a > b")
    down = cut(ends.select(F.col("src").alias("from"), F.col("dst").alias("id")))
    above = down.groupBy("id").agg(F.count("*").alias("above"))
    start = ranks.select("id").join(above, "id", "left").select("id", F.coalesce("above", F.lit(0)).alias("above"), F.array().cast("array<int>").alias("used"))
    lowest = F.array_min(F.array_except(F.sequence(F.lit(0), F.size("used")), "used"))
    history, coloured, rest = [], None, start
    while True:
        rest = cut(rest)
        n, lines = rest.agg(F.count("*"), F.coalesce(F.sum("above"), F.lit(0))).first()
        if history:
            history[-1] = n
        if len(history) == limit or (history and not n):
            break
        if lines <= ALONE:
            found = cut(_finished(rest, down, limit - len(history)))
            coloured = found.select("id", "colour") if coloured is None else coloured.union(found.select("id", "colour"))
            at = {r["round"]: r["n"] for r in found.groupBy("round").agg(F.count("*").alias("n")).collect()}  # a row a round
            for k in range(1, max((x for x in at if x is not None), default=1) + 1):
                n -= at.get(k, 0)
                history.append(n)
            return coloured, history
        done = rest.where("above = 0").select("id", lowest.alias("colour"))
        coloured = done if coloured is None else coloured.union(done)
        got = down.join(done.withColumnRenamed("id", "from"), "from").groupBy("id").agg(F.count("*").alias("n"), F.collect_set("colour").alias("more"))
        rest = rest.where("above > 0").join(got, "id", "left").select("id", (F.col("above") - F.coalesce("n", F.lit(0))).alias("above"), F.when(F.col("n").isNull(), F.col("used")).otherwise(F.array_union("used", "more")).alias("used"))
        history.append(-1)  # known when the next frame is there
    return coloured.union(rest.select("id", F.lit(None).cast("int"))), history


#: Lines between vertices without a colour that one task takes; above it, a round is a plan.
ALONE = 1_000_000


def _finished(rest: DataFrame, down: DataFrame, limit: int) -> DataFrame:
    """id, colour, round: the remaining rounds of ``coloring`` in one task, ``limit`` at most."""
    open_ = rest.select("id")
    lines = down.join(open_, "id", "left_semi").join(open_.withColumnRenamed("id", "from"), "from", "left_semi")

    def run(vertices: pa.Table, lines: pa.Table) -> pa.Table:
        ids, used = vertices["id"].to_pylist(), [set(x) for x in vertices["used"].to_pylist()]
        at = {v: k for k, v in enumerate(ids)}
        below, above, colour, round_ = [[] for _ in ids], [0] * len(ids), [None] * len(ids), [None] * len(ids)
        for a, b in zip(lines["from"].to_pylist(), lines["id"].to_pylist(), strict=True):
            below[at[a]].append(at[b])
            above[at[b]] += 1
        now, r = [k for k, n in enumerate(above) if not n], 0
        while now and r < limit:
            r, later = r + 1, []
            for k in now:
                colour[k], round_[k] = next(c for c in range(len(used[k]) + 1) if c not in used[k]), r
            for k in now:
                for w in below[k]:
                    used[w].add(colour[k])
                    above[w] -= 1
                    if not above[w]:
                        later.append(w)
            now = later
        return pa.table([pa.array(ids, pa.int64()), pa.array(colour, pa.int32()), pa.array(round_, pa.int32())], names=["id", "colour", "round"])

    one = F.lit(0).alias("one")
    return rest.select("id", "used").groupBy(one).cogroup(lines.toDF("from", "id").groupBy(one)).applyInArrow(run, "id long, colour int, round int")


def coloring_program() -> eng.Program:
    """The same colouring gathered over all edges: the highest priority among neighbours
    without a colour, and the colours in use.  Values are (colour, priority)."""
    bring = lambda: F.expr("struct(if(value.colour is null, value.rank, null) as top, if(value.colour is null, cast(array() as array<int>), array(value.colour)) as used)")
    meet = lambda c: F.struct(F.max(c["top"]).alias("top"), F.array_distinct(F.flatten(F.collect_set(c["used"]))).alias("used"))
    both = lambda a, b: F.struct(F.greatest(a["top"], b["top"]).alias("top"), F.array_union(a["used"], b["used"]).alias("used"))

    def take(old, acc):
        used = acc["used"]
        lowest = F.array_min(F.array_except(F.sequence(F.lit(0), F.size(used)), used))
        free = old["colour"].isNull() & (acc["top"].isNull() | (acc["top"] < old["rank"]))
        return F.struct(F.when(free, lowest).otherwise(old["colour"]).alias("colour"), old["rank"].alias("rank"))

    return eng.Program("all", "all", bring, meet, meet, take, both)


def coloring_engine(edges: DataFrame, limit: int = 1000, **engine) -> tuple[DataFrame, list[int]]:
    """``coloring`` by an engine over any cut; every round gathers over all edges."""
    with eng.reused(edges.where("src <> dst")) as kept:
        near = kept.union(kept.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *kept.columns[2:])).select("src", "dst").distinct()
        rank = F.struct(F.col("deg"), F.xxhash64("id").alias("mix"), F.col("id"))
        state = near.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("deg")).select("id", F.struct(F.lit(None).cast("int").alias("colour"), rank.alias("rank")).alias("value"))
        found = eng.run_until(kept, coloring_program(), state, F.count_if(F.col("value.colour").isNull()), lambda h: not h[-1], limit, **engine)
    return found.vertices.select("id", F.col("value.colour").alias("colour")), found.history


def coloring_sync(edges: DataFrame, rounds: int = 5) -> list[int]:
    """Conflicts after each round when all vertices choose at once from stale colours."""
    both = cut(edges.union(edges.select("dst", "src")).where("src <> dst").distinct())
    state = cut(both.select(F.col("src").alias("id")).distinct().select("id", F.lit(0).alias("colour")))
    out = []
    for _ in range(rounds):
        used = both.join(state.select(F.col("id").alias("dst"), "colour"), "dst").groupBy(F.col("src").alias("id")).agg(F.collect_set("colour").alias("used"))
        state = cut(used.select("id", F.array_min(F.array_except(F.sequence(F.lit(0), F.size("used")), "used")).alias("colour")))
        out.append(conflicts(both, state).first()[0])
    return out


def conflicts(both: DataFrame, colours: DataFrame) -> DataFrame:
    a, b = colours.select(F.col("id").alias("src"), F.col("colour").alias("x")), colours.select(F.col("id").alias("dst"), F.col("colour").alias("y"))
    return both.where("src < dst").join(a, "src").join(b, "dst").agg(F.sum((F.col("x") == F.col("y")).cast(LONG)).alias("conflicts"))


# --- factorisation -------------------------------------------------------------------


def start_factors(ids: DataFrame, d: int, seed: int) -> DataFrame:
    """id, f: small positive numbers from hashes, the same wherever they are made."""
    one = lambda k: F.lit(0.5) + F.pmod(F.xxhash64("id", F.lit(seed), k), F.lit(1000)) / 1000.0
    return ids.select("id", F.transform(F.sequence(F.lit(0), F.lit(d - 1)), lambda k: one(k) / d**0.5).alias("f"))


def normal_equations(ratings: DataFrame, own: str, other: str, factors: DataFrame, d: int, reg: float) -> DataFrame:
    """id, f: ridge solutions.  Sums of outer products are combined a task before the
    exchange and again behind it; only d * (d + 3) / 2 numbers a vertex travel."""
    met = ratings.select(F.col(own).alias("id"), F.col(other).alias("o"), "rating").join(factors.withColumnRenamed("id", "o"), "o").select("id", "f", "rating")
    if d == 1:
        f = F.get(F.col("f"), 0)
        one = met.groupBy("id").agg(F.sum(f * f).alias("a"), F.sum(f * F.col("rating")).alias("b"), F.count("*").alias("n"))
        return one.select("id", F.array(F.col("b") / (F.col("a") + reg * F.col("n"))).alias("f"))
    size = d * (d + 1) // 2
    upper = np.triu_indices(d)

    def partial(batches):
        for batch in batches:
            t = pa.Table.from_batches([batch])
            ids = t["id"].to_numpy()
            f = np.array(t["f"].to_pylist(), float).reshape(-1, d)
            r = t["rating"].to_numpy()
            keys, at = np.unique(ids, return_inverse=True)
            turn = np.argsort(at, kind="stable")
            cuts = np.searchsorted(at[turn], np.arange(len(keys)))
            rows = np.concatenate([f[:, upper[0]] * f[:, upper[1]], f * r[:, None], np.ones((len(f), 1))], 1)[turn]
            sums = np.add.reduceat(rows, cuts, axis=0) if len(keys) else np.zeros((0, size + d + 1))
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(list(sums), pa.list_(pa.float64()))], names=["id", "s"])

    def solve(batches):
        for batch in batches:
            sums = np.array(batch.column(1).to_pylist(), float).reshape(-1, size + d + 1)
            a = np.zeros((len(sums), d, d))
            a[:, upper[0], upper[1]] = a[:, upper[1], upper[0]] = sums[:, :size]
            a[:, np.arange(d), np.arange(d)] += reg * sums[:, -1:]
            x = np.linalg.solve(a, sums[:, size : size + d, None])[..., 0] if len(sums) else np.zeros((0, d))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(x), pa.list_(pa.float64()))], names=["id", "f"])

    parts = met.mapInArrow(partial, "id long, s array<double>")
    whole = parts.groupBy("id").agg(F.array(*[F.sum(F.get("s", k)) for k in range(size + d + 1)]).alias("s"))
    return whole.mapInArrow(solve, "id long, f array<double>")


def als(ratings: DataFrame, d: int, iters: int = 5, reg: float = 0.1, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    ratings = cut(ratings.select("user", "item", "rating"))
    items = cut(start_factors(ratings.select(F.col("item").alias("id")).distinct(), d, seed))
    users = items
    for _ in range(iters):
        users = cut(normal_equations(ratings, "user", "item", items, d, reg))
        items = cut(normal_equations(ratings, "item", "user", users, d, reg))
    return users, items


def sgd(ratings: DataFrame, d: int, iters: int = 10, rate: float = 0.3, reg: float = 0.01, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """Gradient steps batched by super-step: every vertex moves by the mean gradient of its edges."""
    ratings = cut(ratings.select("user", "item", "rating"))
    users = cut(start_factors(ratings.select(F.col("user").alias("id")).distinct(), d, seed))
    items = cut(start_factors(ratings.select(F.col("item").alias("id")).distinct(), d, seed + 1))
    mean = ratings.agg(F.avg("rating")).first()[0] or 0.0
    level = max(1e-9, mean) ** 0.5
    users, items = (cut(x.select("id", F.transform("f", lambda v: v * level).alias("f"))) for x in (users, items))
    for _ in range(iters):
        met = ratings.join(users.select(F.col("id").alias("user"), F.col("f").alias("u")), "user").join(items.select(F.col("id").alias("item"), F.col("f").alias("m")), "item")
        met = met.withColumn("e", F.col("rating") - dot("u", "m"))
        step = lambda own, other, key: met.groupBy(F.col(key).alias("id")).agg(F.array(*[F.avg(F.col("e") * F.get(other, k) - reg * F.get(own, k)) for k in range(d)]).alias("g"))
        scale = rate / max(1.0, mean)
        move = lambda x, g: cut(x.join(g, "id").select("id", F.zip_with("f", "g", lambda a, b: a + scale * b).alias("f")))
        users, items = move(users, step("u", "m", "user")), move(items, step("m", "u", "item"))
    return users, items


def dot(a: str, b: str):
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def predict(pairs: DataFrame, users: DataFrame, items: DataFrame) -> DataFrame:
    rows = pairs.join(users.select(F.col("id").alias("user"), F.col("f").alias("u")), "user").join(items.select(F.col("id").alias("item"), F.col("f").alias("m")), "item")
    return rows.withColumn("predicted", dot("u", "m")).drop("u", "m")


def rmse(ratings: DataFrame, users: DataFrame, items: DataFrame) -> DataFrame:
    e = F.col("predicted") - F.col("rating")
    return predict(ratings, users, items).agg(F.sqrt(F.avg(e * e)).alias("rmse"), F.count("*").alias("n"))
