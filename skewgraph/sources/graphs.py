"""Edge lists built from the given tables, and readers for edge and adjacency files.

Every builder returns src, dst (BIGINT), distinct and without self loops; ``SQL`` holds
the same graphs for the oracle."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import sql_unit, unit

KIND = 10**12
#: Step of the other ends that generated graphs deal round.
STEP = 7919
#: Other ends of a vertex that are made at once.
PIECE = 4096
CUSTOMER, PART, SUPPLIER, NATION, REGION, ORDER, USER, ITEM, DOC, LINE, PAGE, LINK, VECTOR, TURN = range(1, 15)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def node(kind: int, key) -> Column:
    return F.lit(kind * KIND).cast("long") + (F.col(key) if isinstance(key, str) else key).cast("long")


def _edges(df: DataFrame, src: Column, dst: Column) -> DataFrame:
    return df.select(src.cast("long").alias("src"), dst.cast("long").alias("dst")).where("src <> dst").distinct()


def customer_part(spark, d):
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    li = table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    return _edges(li.join(o, li["l_orderkey"] == o["o_orderkey"]), node(CUSTOMER, "o_custkey"), node(PART, "l_partkey"))


def ratings(spark, d):
    """user, item, rating: mean quantity of a customer's purchases of a part."""
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    li = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).groupBy(F.col("o_custkey").alias("user"), F.col("l_partkey").alias("item")).agg(F.avg("l_quantity").alias("rating"))


def event_ratings(spark, d):
    """user, item, rating: mean value of a user's events with an item."""
    e = table(spark, d, "events").select(F.col("user_id").alias("user"), F.get_json_object("props", "$.k").cast("long").alias("item"), "value")
    return e.where("user is not null and item is not null and value is not null").groupBy("user", "item").agg(F.avg("value").alias("rating"))


def part_supplier(spark, d):
    return _edges(table(spark, d, "lineitem"), node(PART, "l_partkey"), node(SUPPLIER, "l_suppkey"))


def commerce(spark, d):
    near = [
        _edges(table(spark, d, "supplier"), node(SUPPLIER, "s_suppkey"), node(NATION, "s_nationkey")),
        _edges(table(spark, d, "customer"), node(CUSTOMER, "c_custkey"), node(NATION, "c_nationkey")),
        _edges(table(spark, d, "nation"), node(NATION, "n_nationkey"), node(REGION, "n_regionkey")),
    ]
    out = customer_part(spark, d).union(part_supplier(spark, d))
    for e in near:
        out = out.union(e)
    return out


def _skewed(n: Column, offset: int) -> Column:
    u = unit(F.col("l_orderkey") * 8 + F.col("l_linenumber") + offset)
    return F.floor(n * (u * u * u * u)).cast("long")


def zipf(spark, d):
    """In-degrees follow a power law: targets are squeezed towards small ids."""
    n = table(spark, d, "orders").agg(F.count("*").alias("n"))
    li = table(spark, d, "lineitem").select("l_orderkey", "l_linenumber").join(F.broadcast(n))  # one row
    return _edges(li, F.col("l_orderkey"), _skewed(F.col("n"), 0))


def zipf2(spark, d):
    """Skewed in both directions by different hubs."""
    n = table(spark, d, "part").agg(F.count("*").alias("n"))
    li = table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey").join(F.broadcast(n))  # one row
    into = li.select(F.col("l_partkey").alias("a"), (F.col("n") - 1 - _skewed(F.col("n"), 0)).alias("b"))
    out = li.select(_skewed(F.col("n"), 7919).alias("a"), F.col("l_partkey").alias("b"))
    return _edges(into.union(out), F.col("a"), F.col("b"))


def order_chain(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = table(spark, d, "orders").select("o_orderkey", F.lead("o_orderkey").over(w).alias("next"))
    return _edges(o.where("next is not null"), F.col("o_orderkey"), F.col("next"))


def part_sequence(spark, d):
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey")
    li = table(spark, d, "lineitem").select("l_partkey", F.lead("l_partkey").over(w).alias("next"))
    return _edges(li.where("next is not null"), node(PART, "l_partkey"), node(PART, "next"))


def page_link(spark, d):
    links = table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return _edges(links, node(PAGE, "page_id"), node(LINK, text_id(F.col("href"))))


def text_id(text: Column) -> Column:
    """Forty bits of a digest, as a number."""
    return F.conv(F.substring(F.md5(text), 1, 10), 16, 10).cast("long") % KIND


def id_map(rows: DataFrame, key: str) -> DataFrame:
    """key, id of the different values of a text column; an id of two keys raises."""
    ids = rows.select(F.col(key).cast("string").alias("key")).where("key is not null").distinct().withColumn("id", text_id(F.col("key")))
    shared = ids.groupBy("id").agg(F.count("*").alias("n")).where("n > 1").count()
    if shared:
        raise ValueError(f"{shared} ids of {key} would stand for several keys")
    return ids


def user_item(spark, d):
    return _edges(table(spark, d, "events"), node(USER, "user_id"), node(ITEM, F.get_json_object("props", "$.k")))


def user_follow(spark, d):
    """User of an event to the user of the next one.  Days are ordered apart; a table of
    one row a day links the last event of a day to the first of the next."""
    e = table(spark, d, "events").select("user_id", "ts", "event_id", F.to_date("ts").alias("day"))
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    inner = e.select(F.col("user_id").alias("a"), F.lead("user_id").over(w).alias("b")).where("b is not null")
    ends = e.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    across = ends.select(F.col("last").alias("a"), F.lead("first").over(Window.orderBy("day")).alias("b")).where("b is not null")
    return _edges(inner.union(across), node(USER, "a"), node(USER, "b"))


def doc_line(spark, d):
    lines = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where("length(line) > 0")
    return _edges(lines, node(DOC, "doc_id"), node(LINE, text_id(F.col("line"))))


def turn_chain(spark, d):
    t = table(spark, d, "conversations")
    w = Window.partitionBy("conv_id").orderBy("turn")
    t = t.select((F.col("conv_id") * 1000 + F.col("turn")).alias("a"), (F.col("conv_id") * 1000 + F.lead("turn").over(w)).alias("b"))
    return _edges(t.where("b is not null"), node(TURN, "a"), node(TURN, "b"))


def vec_knn(spark, d, k: int = 5):
    """The k nearest of the same label by integer inner product, ties to the smaller id.

    Every pair is scored, block against block as one matrix product; a block keeps k candidates
    a vector, and a window takes the best of all blocks.  Pairs without a score (null or
    differently long vectors) come last."""
    v = table(spark, d, "embeddings").where("label is not null and vec_id is not null").select("vec_id", "label", F.transform("embedding", lambda x: F.floor(x.cast("double") * 1024).cast("long")).alias("v"))
    blocks = v.groupBy("label").agg(F.ceil(F.count("*") / VECTORS).cast("int").alias("blocks"))
    v = v.join(blocks, "label").withColumn("own", F.pmod(F.xxhash64("vec_id"), "blocks").cast("int"))
    each = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    a = v.select("vec_id", "label", "v", F.col("own").alias("at"), each.alias("with"))
    b = v.select("vec_id", "label", "v", each.alias("at"), F.col("own").alias("with"))
    b = b.toDF(*b.columns)  # columns of its own
    key = ("label", "at", "with")
    pairs = a.groupBy(*key).cogroup(b.groupBy(*key)).applyInArrow(lambda x, y: _nearest(x, y, k), "a long, b long, s long")
    best = pairs.withColumn("r", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("s"), "b"))).where(F.col("r") <= k)
    return _edges(best, node(VECTOR, "a"), node(VECTOR, "b"))


#: Vectors of a block that is scored at once, and rows of it in one matrix product.
VECTORS, SLICE = 4096, 512


def _matrix(rows: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids in ascending order, lengths (-1: null or holding null) and components, padded with 0."""
    rows = rows.sort_by("vec_id")
    lists = rows["v"].combine_chunks()
    lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
    n, flat = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False), lists.flatten()
    at = np.repeat(np.arange(len(n)), n), np.arange(len(flat)) - np.repeat(np.cumsum(n) - n, n)
    x = np.zeros((len(n), max(n, default=0)), np.int64)
    x[at] = flat.fill_null(0).to_numpy(zero_copy_only=False)
    n = np.where(lists.is_null().to_numpy(zero_copy_only=False), -1, n)
    n[at[0][flat.is_null().to_numpy(zero_copy_only=False)]] = -1
    return rows["vec_id"].to_numpy(), n, x


def _nearest(a: pa.Table, b: pa.Table, k: int) -> pa.Table:
    """a, b, s: for each row of ``a`` its k best rows of ``b``."""
    out = [[], [], []]
    if a.num_rows and b.num_rows:
        (ids, n, x), (others, m, y) = _matrix(a), _matrix(b)
        width = max(x.shape[1], y.shape[1])
        x, y = (np.pad(z, ((0, 0), (0, width - z.shape[1]))) for z in (x, y))
        size = len(others)
        # a key orders pairs by score, then id; floats hold it exactly where it is under 2^53
        top = max(map(int, (x.max(initial=0), -int(x.min(initial=0))))) * max(map(int, (y.max(initial=0), -int(y.min(initial=0))))) * width + 1
        kind = np.float64 if 2 * top * size < 2**53 else object
        x, y, place = x.astype(kind), y.astype(kind).T, np.arange(size).astype(kind)
        for lo in range(0, len(ids), SLICE):
            part = slice(lo, lo + SLICE)
            scored = (n[part, None] == m[None]) & (n[part, None] >= 0)
            keys = np.where(scored, x[part] @ y, -top) * size - place
            none = ids[part, None] == others[None]
            keys[none] = -2 * top * size
            best = np.argpartition(keys, size - k, axis=1)[:, size - k :] if size > k and kind is np.float64 else np.argsort(keys, axis=1)[:, -k:]
            row = np.arange(best.shape[0])[:, None]
            keep = ~none[row, best]
            score = -((-keys[row, best]) // size)
            out[0].append(np.broadcast_to(ids[part, None], best.shape)[keep])
            out[1].append(others[best][keep])
            out[2].append(pa.array([int(s) for s in score[keep]], pa.int64(), mask=~scored[row, best][keep]))
    flat = [np.concatenate(c) if c else np.zeros(0, np.int64) for c in out[:2]]
    return pa.table([pa.array(flat[0], pa.int64()), pa.array(flat[1], pa.int64()), pa.chunked_array(out[2], pa.int64())], names=["a", "b", "s"])


GRAPHS = {f.__name__: f for f in (commerce, part_supplier, customer_part, order_chain, part_sequence, zipf, zipf2, user_item, user_follow, page_link, doc_line, turn_chain, vec_knn)}


def _n(kind: int, key: str) -> str:
    return f"{kind * KIND}::bigint + ({key})::bigint"


def _d(body: str) -> str:
    return f"select distinct src::bigint as src, dst::bigint as dst from ({body}) where src <> dst"


_CP = f"select {_n(CUSTOMER, 'o_custkey')} as src, {_n(PART, 'l_partkey')} as dst from lineitem join orders on l_orderkey = o_orderkey"
_PS = f"select {_n(PART, 'l_partkey')} as src, {_n(SUPPLIER, 'l_suppkey')} as dst from lineitem"
_MD5 = "('0x' || substr(md5({}), 1, 10))::bigint % 1000000000000"


def _zip(n: str, off: int) -> str:
    u = f"({sql_unit(f'l_orderkey * 8 + l_linenumber + {off}')})"
    return f"floor({n} * ({u} * {u} * {u} * {u}))::bigint"


SQL = {
    "customer_part": _d(_CP),
    "part_supplier": _d(_PS),
    "commerce": _d(
        f"{_CP} union all {_PS} union all select {_n(SUPPLIER, 's_suppkey')}, {_n(NATION, 's_nationkey')} from supplier "
        f"union all select {_n(CUSTOMER, 'c_custkey')}, {_n(NATION, 'c_nationkey')} from customer union all select {_n(NATION, 'n_nationkey')}, {_n(REGION, 'n_regionkey')} from nation"
    ),
    "zipf": _d(f"select l_orderkey as src, {_zip('(select count(*) from orders)', 0)} as dst from lineitem"),
    "zipf2": _d(f"select l_partkey as src, (select count(*) from part) - 1 - {_zip('(select count(*) from part)', 0)} as dst from lineitem union all select {_zip('(select count(*) from part)', 7919)}, l_partkey from lineitem"),
    "order_chain": _d("select o_orderkey as src, lead(o_orderkey) over (partition by o_custkey order by o_orderdate, o_orderkey) as dst from orders"),
    "part_sequence": _d(f"select {_n(PART, 'l_partkey')} as src, {_n(PART, 'lead(l_partkey) over (partition by l_orderkey order by l_linenumber, l_partkey)')} as dst from lineitem"),
    "page_link": _d(f"""select {_n(PAGE, 'page_id')} as src, {_n(LINK, _MD5.format('href'))} as dst from (select page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as href from pages)"""),
    "user_item": _d(f"select {_n(USER, 'user_id')} as src, {_n(ITEM, 'json_extract_string(props, chr(36) || chr(46) || chr(107))')} as dst from events"),
    "user_follow": _d(f"select {_n(USER, 'user_id')} as src, {_n(USER, 'lead(user_id) over (order by ts, event_id)')} as dst from events"),
    "doc_line": _d(f"select {_n(DOC, 'doc_id')} as src, {_n(LINE, _MD5.format('line'))} as dst from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) where length(line) > 0"),
    "turn_chain": _d(f"select {_n(TURN, 'conv_id * 1000 + turn')} as src, {_n(TURN, 'conv_id * 1000 + lead(turn) over (partition by conv_id order by turn)')} as dst from conversations"),
    "vec_knn": _d(
        f"""select {_n(VECTOR, 'a')} as src, {_n(VECTOR, 'b')} as dst from (select a.vec_id as a, b.vec_id as b, row_number() over (partition by a.vec_id order by list_inner_product(a.v, b.v) desc, b.vec_id) as r
        from (select vec_id, label, list_transform(embedding, lambda x: floor(1024 * x::double)) as v from embeddings) a join (select vec_id, label, list_transform(embedding, lambda x: floor(1024 * x::double)) as v from embeddings) b on a.label = b.label and a.vec_id <> b.vec_id) where r <= 5"""
    ),
}


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", src: str = "src", dst: str = "dst", sep: str = "\t") -> DataFrame:
    """Edge list from Parquet, ORC, JSON, CSV with a header, or text lines ``src<sep>dst``."""
    if fmt == "text":
        halves = F.split("value", sep)
        df = spark.read.text(path).select(halves[0].alias(src), halves[1].alias(dst))
    elif fmt == "csv":
        df = spark.read.csv(path, header=True, sep=sep)
    else:
        df = spark.read.format(fmt).load(path)
    return df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"))


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``dst<tab>n<tab>src,src,...``: dst, indeg, srcs.  The in-degree is in the line."""
    parts = F.split("value", "\t")
    return spark.read.text(path).select(parts[0].cast("long").alias("dst"), parts[1].cast("int").alias("indeg"), F.transform(F.split(parts[2], ","), lambda x: x.cast("long")).alias("srcs"))


def to_adjacency_lines(edges: DataFrame) -> DataFrame:
    """Text lines for ``read_adjacency``; lists grow with in-degree, so this is for files that
    a user asks for, not for plans."""
    grouped = edges.groupBy("dst").agg(F.sort_array(F.collect_list("src")).alias("srcs"))
    return grouped.select(F.concat_ws("\t", F.col("dst").cast("string"), F.size("srcs").cast("string"), F.array_join(F.transform("srcs", lambda x: x.cast("string")), ",")).alias("value"))


def power_law(spark: SparkSession, n: int, alpha: float, seed: int = 42, parts: int | None = None) -> DataFrame:
    """id, deg, start: degrees of ``n`` vertices by the inverse of the (continuous) law, and
    where the dealing of their other ends begins."""
    u = (F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(1 << 40)) + 1) / float(1 << 40)
    degree = F.least(F.floor(F.pow(u, F.lit(-1.0 / (alpha - 1)))), F.lit(n - 1)).cast("long")
    start = F.pmod(F.xxhash64("id", F.lit(seed + 1)), F.lit(n))
    return spark.range(0, n, 1, parts or spark.sparkContext.defaultParallelism).select("id", degree.alias("deg"), start.alias("start"))


def zipf_generated(spark: SparkSession, n: int, alpha: float, seed: int = 42, skew: str = "in", parts: int | None = None) -> DataFrame:
    """Power-law graph of ``n`` vertices: the other ends are dealt round, so their degrees are
    almost equal."""
    each = power_law(spark, n, alpha, seed, parts)
    # other ends repeat after a whole ring, and no sooner; those of a hub are made a piece at a time
    last = F.least("deg", F.lit(n // math.gcd(n, STEP)))
    first = F.explode(F.sequence(F.lit(1).cast("long"), last, F.lit(PIECE).cast("long"))).alias("first")
    pieces = each.where("deg > 0").select("id", "start", last.alias("last"), first)
    ends = pieces.select("id", "start", F.explode(F.sequence("first", F.least(F.col("first") + (PIECE - 1), "last"))).alias("k"))
    ends = ends.select("id", ((F.col("start") + F.col("k") * STEP) % n).alias("other")).where("id <> other")
    return ends.select(F.col("other").alias("src"), F.col("id").alias("dst")) if skew == "in" else ends.select(F.col("id").alias("src"), F.col("other").alias("dst"))


def zipf2_generated(spark: SparkSession, n: int, alpha_in: float, alpha_out: float, seed: int = 42) -> DataFrame:
    return zipf_generated(spark, n, alpha_in, seed).union(zipf_generated(spark, n, alpha_out, seed + 10, "out")).distinct()
