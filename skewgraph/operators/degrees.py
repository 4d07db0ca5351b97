"""Degrees, degree classes, histograms and exponent estimates."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


#: Ids that are broadcast at most, after they were counted.
BROADCAST = 2_000_000


def degrees(edges: DataFrame, direction: str = "in") -> DataFrame:
    """id, deg: partial counts a task, then one exchange."""
    return edges.groupBy(F.col("dst" if direction == "in" else "src").alias("id")).agg(F.count("*").alias("deg"))


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def default_theta(p: int) -> int:
    """Threshold on in-degree: 100 on large clusters, 20 on a few shards."""
    return 100 if p >= 24 else 20


def classify(edges: DataFrame, theta: int | None, direction: str = "in") -> DataFrame:
    """id, deg, high for every vertex; high iff deg > theta (None: never)."""
    own, other = ("dst", "src") if direction == "in" else ("src", "dst")
    ends = F.explode(F.array(*[F.struct(F.col(c).alias("id"), F.lit(n).cast("long").alias("n")) for c, n in ((own, 1), (other, 0))])).alias("r")
    keys = [c for c in ("graph",) if c in edges.columns]
    rows = edges.select(*keys, ends).groupBy(*keys, "r.id").agg(F.sum("r.n").alias("deg"))
    return rows.withColumn("high", F.lit(False) if theta is None else F.col("deg") > theta)


def high_ids(edges: DataFrame, theta: int, direction: str = "in", broadcast_limit: int = BROADCAST) -> DataFrame:
    """id, true for high vertices; broadcast only after their number was counted."""
    high = degrees(edges, direction).where(F.col("deg") > theta).select("id", F.lit(True).alias("high"))
    return F.broadcast(high) if high.count() <= broadcast_limit else high


def histogram(edges: DataFrame, direction: str = "in") -> DataFrame:
    return degrees(edges, direction).groupBy("deg").agg(F.count("*").alias("vertices"))


def top_share(edges: DataFrame, fraction: float) -> DataFrame:
    """Share of edges that end at the top ``fraction`` of vertices by in-degree.

    Works on the histogram, whose size is that of the number of different degrees."""
    n = vertices(edges).agg(F.count("*").alias("n"))
    h = histogram(edges)
    w = Window.orderBy(F.desc("deg"))
    h = h.withColumn("before", F.coalesce(F.sum("vertices").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    h = h.join(F.broadcast(n))  # one row
    room = F.greatest(F.lit(0), F.least(F.col("vertices"), F.floor(F.col("n") * fraction) - F.col("before")))
    return h.agg(F.sum(room * F.col("deg")).cast("long").alias("top_edges"), F.sum(F.col("vertices") * F.col("deg")).cast("long").alias("all_edges"))


def fit_alpha(degs: DataFrame, least: int = 2) -> DataFrame:
    """Maximum-likelihood exponent of the tail from ``least`` on."""
    tail = degs.where(F.col("deg") >= least)
    return tail.agg((1 + F.count("*") / F.sum(F.log(F.col("deg") / (least - 0.5)))).alias("alpha"), F.count("*").alias("n"))
