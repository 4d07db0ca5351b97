"""Replicas of a placement, replication and balance measures, message and byte counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import sql_vertex_hash, vertex_hash


#: Shards of a vertex are bits of columns of so many each.
WORD = 62


def build(placement: DataFrame, p: int, masters: DataFrame | None = None) -> DataFrame:
    """v, shard, is_master: shards that hold an edge of v, and its master's shard even where
    it holds none.  ``masters``: v, shard of vertices that a cut put somewhere itself; all
    others are elected by hash."""
    touched = placement.select(F.explode(F.array("src", "dst")).alias("v"), "shard").distinct()
    home = touched.select("v").distinct().select("v", vertex_hash(F.col("v"), p).alias("shard"))
    if masters is not None:
        home = home.join(masters.select("v", F.col("shard").alias("chosen")), "v", "left").select("v", F.coalesce("chosen", "shard").alias("shard"))
    both = touched.withColumn("m", F.lit(0)).union(home.withColumn("m", F.lit(1)))
    return both.groupBy("v", "shard").agg((F.max("m") == 1).alias("is_master"))


def replication(replicas: DataFrame) -> DataFrame:
    """vertices, replicas, mirrors, lambda."""
    n, m = F.count("*"), F.sum(F.col("is_master").cast("long"))
    return replicas.agg(m.alias("vertices"), n.alias("replicas"), (n - m).alias("mirrors"), (n / m).alias("lambda"))


def balance(placement: DataFrame, p: int) -> DataFrame:
    """edges, most, rho: the fullest shard over the mean of all p."""
    per = placement.groupBy("shard").agg(F.count("*").alias("n"))
    return per.agg(F.sum("n").alias("edges"), F.max("n").alias("most"), (F.max("n") * p / F.sum("n")).alias("rho"))


def measured(placement: DataFrame, p: int, masters: DataFrame | None = None) -> DataFrame:
    """vertices, replicas, mirrors, lambda, rho: what ``replication`` of ``build`` and ``balance``
    say, in one pass, and by graph where the placement is of several.  The shards of a vertex are
    bits, the edges of a shard a row beside them."""
    keys = [c for c in ("graph",) if c in placement.columns]
    words = range(-(-p // WORD))
    bit = lambda at, k: F.expr(f"case when {at} div {WORD} = {k} then shiftleft(1L, cast({at} % {WORD} as int)) else 0L end")
    rows = F.explode(F.array(*[F.struct(F.lit(whole).alias("whole"), F.col(c).cast("long").alias("v")) for c, whole in (("src", False), ("dst", False), ("shard", True))])).alias("r")
    each = placement.select(*keys, "shard", rows).groupBy(*keys, "r.whole", "r.v").agg(F.count("*").alias("n"), *[F.bit_or(bit("shard", k)).alias(f"w{k}") for k in words])
    home = vertex_hash(F.col("v"), p)
    if masters is not None:
        each = each.join(masters.select(*keys, F.lit(False).alias("whole"), F.col("v").cast("long").alias("v"), F.col("shard").alias("chosen")), [*keys, "whole", "v"], "left")
        home = F.coalesce("chosen", home)
    held = sum((F.bit_count(F.col(f"w{k}").bitwiseOR(bit("home", k))) for k in words), F.lit(0)).cast("long")
    each = each.withColumn("home", home).select(*keys, "whole", "n", held.alias("held"))
    n, m = F.coalesce(F.sum(F.when(~F.col("whole"), F.col("held"))), F.lit(0)), F.sum(F.when(~F.col("whole"), 1))
    edges, most = (f(F.when(F.col("whole"), F.col("n"))) for f in (F.sum, F.max))
    return each.groupBy(*keys).agg(m.alias("vertices"), n.alias("replicas"), (n - m).alias("mirrors"), (n / m).alias("lambda"), (most * p / edges).alias("rho"))


def vertex_balance(replicas: DataFrame, p: int) -> DataFrame:
    per = replicas.groupBy("shard").agg(F.count("*").alias("n"))
    return per.agg(F.sum("n").alias("replicas"), F.max("n").alias("most"), (F.max("n") * p / F.sum("n")).alias("rho"))


def by_class(replicas: DataFrame, classes: DataFrame) -> DataFrame:
    """high, vertices, replicas, lambda for the two degree classes."""
    each = replicas.groupBy("v").agg(F.count("*").alias("n"))
    rows = classes.join(each, classes["id"] == each["v"])
    return rows.groupBy("high").agg(F.count("*").alias("vertices"), F.sum("n").alias("replicas"), (F.sum("n") / F.count("*")).alias("lambda"))


def by_degree(replicas: DataFrame, classes: DataFrame) -> DataFrame:
    """deg, vertices, replicas: for cumulative curves in order of in-degree."""
    each = replicas.groupBy("v").agg(F.count("*").alias("n"))
    return classes.join(each, classes["id"] == each["v"]).groupBy("deg").agg(F.count("*").alias("vertices"), F.sum("n").alias("replicas"))


#: Messages between a master and one mirror in one iteration, by gather and scatter direction,
#: for a low vertex whose in-edges stand together.
LOW = {(g, s): (1 if g in ("none", "in") else 3) + (1 if s in ("in", "all") else 0) for g in ("none", "in", "out", "all") for s in ("none", "out", "in", "all")}
HIGH, UNIFORM, DATAFLOW, GHOST = 4, 5, 4, 2


def low_messages(gather: str, scatter: str) -> int:
    """After turning locality round for programs that only gather over out-edges."""
    if gather in ("out", "none") and scatter in ("in",):
        turn = {"in": "out", "out": "in", "none": "none", "all": "all"}
        gather, scatter = turn[gather], turn[scatter]
    elif gather == "out":
        turn = {"in": "out", "out": "in", "none": "none", "all": "all"}
        gather, scatter = turn[gather], turn[scatter]
    return LOW[gather, scatter]


def messages(edges: DataFrame, p: int, theta: int, gather: str, scatter: str, cut: str | None = None) -> DataFrame:
    """engine, messages in one iteration with all vertices active, each over its own cut:
    hybrid (by out-edges where locality is turned round) for adaptive and uniform, 2D for
    dataflow, the edge-cut with ghosts for ghost, and one message a cut edge for bsp.
    ``cut``: another one for the engines over vertex-cuts."""
    from . import cuts
    from . import degrees as deg

    direction = "out" if turned(gather, scatter) else "in"
    own = cuts.hybrid_cut(edges, p, theta, direction) if cut is None else cuts.partition(edges, cut, p)
    classes = deg.classify(edges, theta, direction).select(F.col("id").alias("v"), "high")
    mirrors = build(own, p).where("not is_master").join(classes, "v").agg(F.count_if(~F.col("high")).alias("low"), F.count_if("high").alias("top"))
    alone = lambda placement: build(placement, p).agg(F.count_if(~F.col("is_master")).alias("n"))
    rows = mirrors.select(F.explode(F.array(*[F.struct(F.lit(e).alias("engine"), (F.col("low") * lo + F.col("top") * hi).alias("messages")) for e, lo, hi in (("adaptive", low_messages(gather, scatter), HIGH), ("uniform", UNIFORM, UNIFORM))])).alias("r")).select("r.engine", "r.messages")
    rows = rows.union(alone(cuts.partition(edges, cut or "two_d", p)).select(F.lit("dataflow"), F.col("n") * DATAFLOW))
    rows = rows.union(alone(cuts.partition(edges, "edge_ghost", p)).select(F.lit("ghost"), F.col("n") * GHOST))
    rows = rows.union(edges.agg(F.count_if(vertex_hash("src", p) != vertex_hash("dst", p)).alias("n")).select(F.lit("bsp"), "n"))
    return rows.select("engine", F.col("messages").cast("long").alias("messages"))


def turned(gather: str, scatter: str) -> bool:
    """Whether locality is by out-edges: programs that gather over these alone."""
    return gather == "out" or (gather == "none" and scatter == "in")


def comm_bytes(counts: DataFrame, vertex_bytes: int, accumulator_bytes: int | None = None, header: int = 8) -> DataFrame:
    """Adds bytes: each message carries an id and vertex data, or an accumulator."""
    body = max(vertex_bytes, accumulator_bytes or 0)
    return counts.withColumn("bytes", F.col("messages") * (header + body))


def sql_replicas(cut: str, p: int) -> str:
    return f"""select v, shard, max(m) = 1 as is_master from (
        select src as v, shard, 0 as m from ({cut}) union all select dst, shard, 0 from ({cut})
        union all select v, {sql_vertex_hash('v', p)}, 1 from (select src as v from ({cut}) union select dst from ({cut}))) group by v, shard"""
