"""Gather-apply-scatter programs on DataFrames and five engines with one result.

A program says which edges it gathers over, what an edge brings (a column over src_value
and edge columns), how contributions combine and how a vertex takes the combination.

A graph is placed once: edges go to the cells of their shards, sorted by the vertex whose
value they need, and are cached there; they never travel again.  The state of a vertex lives
in the cell of its master, with the list of cells that need its value.  A round sends values
to those cells (one row a replica), sums there, and applies at the master.  Engines differ in
how edges are placed and which sums travel:

adaptive  edges by the hybrid cut (or any other); a vertex whose edges all stand at its master,
          as those of low vertices do, has its whole sum there and sends nothing; partial sums
          of the others (high vertices, and edges of the other direction where a program
          gathers over them) meet at the master
uniform   same placement, but partial sums of every vertex travel
bsp       edges at their sender's master; one message an edge travels to the target, uncombined
ghost     edges copied to both ends' masters; a vertex gathers over the copies at its own
dataflow  triplets of edges and vertices by the sending vertex, grouped by target

Cells are shards, folded to the session's shuffle partitions where there are fewer.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import vertex_hash
from ..operators import cuts
from ..operators import degrees as deg
from ..operators.checkpoints import cut

TWO = {F.sum: lambda a, b: a + b, F.min: F.least, F.max: F.greatest, F.bit_or: lambda a, b: a.bitwiseOR(b)}
BACK = {"in": "out", "out": "in", "all": "all", "none": "none"}
ENGINES = ("adaptive", "uniform", "dataflow", "bsp", "ghost")


@dataclass(frozen=True)
class Program:
    gather: str  # in, out, all, none
    scatter: str
    bring: Callable[[], Column]  # over value (of the other end) and edge columns
    combine: Callable[[Column], Column]  # partial combination
    merge: Callable[[Column], Column]  # combination of partial ones
    take: Callable[[Column, Column], Column]  # old value, combination or null
    both: Callable[[Column, Column], Column] | None = None  # combination of two, where merge is none of TWO


def kind(program: Program) -> str:
    """natural: gathers over in-edges or none and scatters over out-edges or none; inverse:
    the other way round; other."""
    if program.gather in ("in", "none") and program.scatter in ("out", "none"):
        return "natural"
    if program.gather in ("out", "none") and program.scatter in ("in", "none"):
        return "inverse"
    return "other"


@dataclass
class Result:
    vertices: DataFrame
    history: list[int] = field(default_factory=list)


@dataclass
class Placed:
    """Edges in their cells: at, other, cell and the edge's columns, cached."""

    engine: str
    cells: int
    shards: int
    local: DataFrame | None  # sums are whole in their cell
    spread: DataFrame | None  # sums are parts, with ``home`` of at
    held: list[DataFrame]
    masters: DataFrame | None

    def home(self, rows: DataFrame, of: str, name: str) -> DataFrame:
        """Adds the cell of the master of vertex ``of``."""
        hashed = vertex_hash(F.col(of), self.shards)
        if self.masters is not None:
            rows = rows.join(self.masters.select(F.col("v").alias(of), F.col("shard").alias("elected")), of, "left")
            hashed = F.coalesce("elected", hashed)
        return rows.withColumn(name, (hashed % self.cells).cast("int")).drop("elected")

    def release(self) -> None:
        for df in self.held:
            df.unpersist()


def oriented(edges: DataFrame, gather: str) -> DataFrame:
    """at (who gathers), other (whose value comes) and the edge's columns."""
    more = [c for c in edges.columns if c not in ("src", "dst")]
    ins = edges.select(F.col("dst").alias("at"), F.col("src").alias("other"), *more)
    outs = edges.select(F.col("src").alias("at"), F.col("dst").alias("other"), *more)
    return {"in": lambda: ins, "out": lambda: outs, "all": lambda: ins.union(outs)}[gather]()


@contextmanager
def reused(edges: DataFrame) -> Iterator[DataFrame]:
    """``edges`` computed once for the frames that are made of them; lost parts are recomputed."""
    kept = edges.persist()
    try:
        yield kept
    finally:
        kept.unpersist()


@contextmanager
def co_partitioned(spark: SparkSession) -> Iterator[None]:
    """Joins on a cell and a vertex use frames that are partitioned by the cell alone."""
    key = "spark.sql.requireAllClusterKeysForCoPartition"
    before = spark.conf.get(key)
    spark.conf.set(key, "false")
    try:
        yield
    finally:
        spark.conf.set(key, before)


def place(edges: DataFrame, engine: str, gather: str, p: int = 48, theta: int | None = None, placement: DataFrame | None = None, masters: DataFrame | None = None, locality: str = "in") -> Placed:
    """Places the edges that a program gathers over.  ``placement``: src, dst, shard and edge
    columns of any cut (default: hybrid cut by ``theta``, with ``locality``); ``masters``: v,
    shard of vertices that the cut put somewhere itself."""
    spark = edges.sparkSession
    cells = min(p, max(1, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    out = Placed(engine, cells, p, None, None, [], masters)
    keep = lambda rows: _kept(out, rows)
    if engine == "dataflow":
        lines = oriented(edges, gather).repartition("other").persist()
        out.held.append(lines)
        out.local = lines
        return out
    if engine == "bsp":
        lines = out.home(out.home(oriented(edges, gather), "other", "cell"), "at", "home")
        out.spread = keep(lines)
        return out
    if engine == "ghost":
        lines = out.home(out.home(oriented(edges, gather), "at", "home"), "other", "there")
        copies = lines.withColumn("cell", F.explode(F.array_distinct(F.array("home", "there")))).drop("there")
        out.local = keep(copies).where("cell = home").drop("home")
        return out
    if placement is None and engine == "adaptive":
        return _by_class(out, edges, gather, deg.default_theta(p) if theta is None else theta, locality)
    if placement is None:
        placement = cuts.hybrid_cut(edges, p, deg.default_theta(p) if theta is None else theta, locality)
    lines = oriented(placement, gather).withColumn("cell", (F.col("shard") % cells).cast("int")).drop("shard")
    lines = keep(out.home(lines, "at", "home"))
    if engine == "uniform":
        out.spread = lines
        return out
    # any cut: vertices all of whose lines stand at their master have whole sums there
    away = lines.groupBy("at").agg(F.bool_or(F.col("cell") != F.col("home")).alias("away")).where("away").select("at").persist()
    out.held.append(away)
    n = away.count()
    if n:
        marked = F.broadcast(away) if n <= 2_000_000 else away
        out.local = keep(lines.join(marked, "at", "left_anti")).drop("home")
        out.spread = keep(lines.join(marked, "at", "left_semi"))
        lines.unpersist()
    else:
        out.local = lines.drop("home")
    return out


def _by_class(out: Placed, edges: DataFrame, gather: str, theta: int, locality: str) -> Placed:
    """Hybrid cut and classes in one step: lines of low vertices in the direction of locality
    are whole at their master, all others are parts.  Each line travels once."""
    high = deg.high_ids(edges, theta, locality)
    own = "dst" if locality == "in" else "src"
    marked = edges.join(high.withColumnRenamed("id", own), own, "left").withColumn("high", F.coalesce("high", F.lit(False)))
    one = lambda of: (vertex_hash(F.col(of), out.shards) % out.cells).cast("int")
    local, spread = [], []
    for direction in ("in", "out") if gather == "all" else (gather,):
        lines = oriented(marked, direction)
        if direction == locality:
            local.append(lines.where("not high").withColumn("cell", one("at")))
            spread.append(lines.where("high").withColumn("cell", one("other")))
        else:  # the edge stands with its other end, or, where that is high, with this one
            spread.append(lines.withColumn("cell", F.when(F.col("high"), one("at")).otherwise(one("other"))))
    if local:
        out.local = _kept(out, local[0].drop("high"))
    parts = spread[0] if len(spread) == 1 else spread[0].union(spread[1])
    parts = _kept(out, parts.drop("high").withColumn("home", one("at")))
    if not parts.isEmpty():
        out.spread = parts
    return out


def _kept(placed: Placed, rows: DataFrame) -> DataFrame:
    rows = rows.repartitionById(placed.cells, F.col("cell")).sortWithinPartitions("cell", "other").persist()
    rows.count()
    placed.held.append(rows)
    return rows


def enter(placed: Placed, state: DataFrame) -> DataFrame:
    """``state`` (id, value, ...) at its masters, with the cells that need its values."""
    if placed.engine == "dataflow":
        return cut(state)
    rows = placed.home(state, "id", "home")
    if placed.engine == "bsp":
        rows = rows.withColumn("cells", F.array("home"))
    else:
        lines = [x.select("cell", F.col("other").alias("id")) for x in (placed.local, placed.spread) if x is not None]
        needed = lines[0] if len(lines) == 1 else lines[0].union(lines[1])
        # a replica is a cell and a vertex; its list is p long at most
        routes = needed.distinct().groupBy("id").agg(F.collect_list("cell").alias("cells"))
        rows = rows.join(routes, "id", "left").withColumn("cells", F.coalesce("cells", F.array().cast("array<int>")))
    return cut(rows)


def values_sent(placed: Placed, state: DataFrame) -> DataFrame:
    """cell, other and values: one row for each replica that needs them."""
    more = [c for c in state.columns if c not in ("id", "home", "cells")]
    rows = state.select(F.explode("cells").alias("cell"), F.col("id").alias("other"), *more)
    return rows.repartitionById(placed.cells, F.col("cell"))


def parts_sent(placed: Placed, program: Program, values: DataFrame) -> DataFrame:
    """home, id, part: partial sums, or for bsp the messages, on their way to masters."""
    met = placed.spread.join(values, ["cell", "other"])
    if placed.engine == "bsp":
        return met.select("cell", "home", F.col("at").alias("id"), program.bring().alias("part"))
    return met.groupBy("cell", "home", F.col("at").alias("id")).agg(program.combine(program.bring()).alias("part"))


def gather(placed: Placed, program: Program, state: DataFrame) -> list[DataFrame]:
    """home, id, acc: whole sums of vertices, from up to two sources."""
    if placed.engine == "dataflow":
        values = state.select(F.col("id").alias("other"), *[c for c in state.columns if c != "id"])
        return [placed.local.join(values, "other").groupBy(F.col("at").alias("id")).agg(program.combine(program.bring()).alias("acc"))]
    values, found = values_sent(placed, state), []
    if placed.local is not None:
        met = placed.local.join(values, ["cell", "other"])
        found.append(met.groupBy(F.col("cell").alias("home"), F.col("at").alias("id")).agg(program.combine(program.bring()).alias("acc")))
    if placed.spread is not None:
        parts = parts_sent(placed, program, values).select("home", "id", "part").repartitionById(placed.cells, F.col("home"))
        found.append(parts.groupBy("home", "id").agg(program.merge(F.col("part")).alias("acc")))
    return found


def with_sums(placed: Placed, program: Program, state: DataFrame, news: DataFrame | None = None) -> DataFrame:
    """``state`` with acc, over the values of ``news`` (default: all)."""
    key = ["id"] if placed.engine == "dataflow" else ["home", "id"]
    # the state was cut from its lineage: its rows, and never the edges, go to their cells again
    rows = state if placed.engine == "dataflow" else state.repartitionById(placed.cells, F.col("home"))
    for k, acc in enumerate(gather(placed, program, state if news is None else news)):
        if k:
            acc = acc.withColumnRenamed("acc", "acc_2")
        rows = rows.join(acc, key, "left")
    if "acc_2" in rows.columns:
        rows = rows.withColumn("acc", F.when(F.col("acc").isNull(), F.col("acc_2")).when(F.col("acc_2").isNull(), F.col("acc")).otherwise((program.both or TWO[program.merge])(F.col("acc"), F.col("acc_2")))).drop("acc_2")
    return rows


def placed_for(edges: DataFrame, program: Program, engine: str, p: int, theta: int | None, placement: DataFrame | None, masters: DataFrame | None, along: str | None = None) -> Placed:
    """The placement that a program's kind asks for: by out-edges for an inverse one."""
    return place(edges, engine, along or program.gather, p, theta, placement, masters, "out" if kind(program) == "inverse" else "in")


def run(edges: DataFrame, program: Program, state: DataFrame, rounds: int, engine: str = "adaptive", p: int = 48, theta: int | None = None, placement: DataFrame | None = None, masters: DataFrame | None = None) -> Result:
    """``rounds`` super-steps over all vertices of ``state`` (id, value, ...)."""
    names = state.columns
    with co_partitioned(edges.sparkSession):
        placed = placed_for(edges, program, engine, p, theta, placement, masters)
        state = enter(placed, state)
        for _ in range(rounds):
            # read by two or three frames of the next round, so each round ends its lineage
            state = cut(with_sums(placed, program, state).withColumn("value", program.take(F.col("value"), F.col("acc"))).drop("acc"))
        placed.release()
    return Result(state.select(*names))


def run_until(edges: DataFrame, program: Program, state: DataFrame, measure: Column, stop: Callable[[list], bool], limit: int, engine: str = "adaptive", p: int = 48, theta: int | None = None, placement: DataFrame | None = None, masters: DataFrame | None = None) -> Result:
    """Super-steps over all vertices until ``stop`` of the history, which holds ``measure`` (the
    aggregator: an aggregate over old and value) of each round, or for ``limit`` rounds."""
    names, history = state.columns, []
    with co_partitioned(edges.sparkSession):
        placed = placed_for(edges, program, engine, p, theta, placement, masters)
        state = enter(placed, state)
        for _ in range(limit):
            rows = with_sums(placed, program, state).withColumn("old", F.col("value"))
            rows = cut(rows.withColumn("value", program.take(F.col("old"), F.col("acc"))).drop("acc"))
            history.append(rows.agg(measure).first()[0])
            state = rows.drop("old")
            if stop(history):
                break
        placed.release()
    return Result(state.select(*names), history)


def run_dynamic(edges: DataFrame, program: Program, state: DataFrame, active: DataFrame, limit: int = 10_000, changed: Callable[[Column, Column], Column] | None = None, engine: str = "adaptive", p: int = 48, theta: int | None = None, placement: DataFrame | None = None, masters: DataFrame | None = None) -> Result:
    """Super-steps until no vertex changes.  Changed vertices scatter: their news travel along
    the program's scatter edges and activate the vertices there, which take them in; programs
    are monotone, so the rest of what they would gather is in their old values already.

    ``state``: id, value; ``active``: id of the vertices whose value is news at first."""
    changed = changed or (lambda old, new: ~old.eqNullSafe(new))
    history = []
    with co_partitioned(edges.sparkSession):
        placed = placed_for(edges, program, engine, p, theta, placement, masters, along=BACK[program.scatter])
        state = enter(placed, state.select("id", "value").join(active.select("id", F.lit(True).alias("news")), "id", "left").withColumn("news", F.coalesce("news", F.lit(False))))
        for _ in range(limit):
            n = state.where("news").count()
            if not n:
                break
            history.append(n)
            rows = with_sums(placed, program, state, state.where("news").drop("news"))
            new = F.when(F.col("acc").isNull(), F.col("value")).otherwise(program.take(F.col("value"), F.col("acc")))
            rows = rows.withColumn("new", new).withColumn("news", F.col("acc").isNotNull() & changed(F.col("value"), F.col("new")))
            state = cut(rows.withColumn("value", F.col("new")).drop("acc", "new"))
        placed.release()
    return Result(state.select("id", "value"), history)


def traffic(edges: DataFrame, program: Program, state: DataFrame, engine: str, p: int = 48, placement: DataFrame | None = None, masters: DataFrame | None = None) -> dict[str, int]:
    """Rows that cross shards in one round with all vertices active, counted: values to
    replicas and partial sums (or messages) to masters.  Cells stand for shards, so the
    session's shuffle partitions should not be fewer; ``dataflow`` counts triplets' sums."""
    spark = edges.sparkSession
    key = "spark.sql.shuffle.partitions"
    before = spark.conf.get(key)
    spark.conf.set(key, max(p, int(before)))
    try:
        with co_partitioned(spark):
            placed = placed_for(edges, program, engine, p, None, placement, masters)
            inside = enter(placed, state)
            if engine == "dataflow":
                values = placed.local.select((F.pmod(F.xxhash64("other"), F.lit(p))).alias("c"), "at").distinct().count()
                out = {"values": inside.count(), "sums": values}
            else:
                values = inside.select("home", F.explode("cells").alias("cell")).where("cell <> home").count()
                sums = parts_sent(placed, program, values_sent(placed, inside)).where("cell <> home").count() if placed.spread is not None else 0
                out = {"values": values, "sums": sums}
            placed.release()
    finally:
        spark.conf.set(key, before)
    return out
