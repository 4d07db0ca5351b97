"""Cuts, replicas, engines, algorithms and theory against the worked example and references."""

import hashlib
import math
import random
from collections import defaultdict

import duckdb
import pytest
from pyspark.sql import functions as F

from skewgraph import registry
from skewgraph.functions import theory
from skewgraph.functions.hashing import vertex_hash
from skewgraph.operators import arcs, cuts, greedy, layout, packed, sweeps
from skewgraph.operators import degrees as deg
from skewgraph.operators import replicas as rep
from skewgraph.operators.checkpoints import cut
from skewgraph.plans import algorithms as al
from skewgraph.plans import catalogue, engine
from skewgraph.sources import graphs as g

SF = "/root/testdata/sf0.001"
TOY = catalogue.TOY


@pytest.fixture(scope="module")
def toy(spark):
    return spark.createDataFrame(TOY, "src long, dst long")


def shards(df):
    return {(r.src, r.dst): r.shard for r in df.collect()}


def test_worked_example(spark, toy):
    rows = {(r.src, r.dst): (r.hybrid, r.high, r.low) for r in catalogue.three_cuts(toy).collect()}
    assert [rows[e][0] for e in TOY] == [1, 2, 0, 1, 2, 0, 0, 2]
    assert [rows[e][1] for e in TOY] == [1, 2, 0, 1, 2, 0, 2, 0]
    assert [rows[e][2] for e in TOY] == [0, 0, 0, 0, 0, 0, 0, 2]


def test_worked_example_mirrors(spark, toy):
    r = catalogue.three_cuts(toy)
    home = spark.createDataFrame([(v, (v - 1) % 3) for v in range(1, 7)], "v long, shard int")
    for name, mirrors in (("hybrid", 4), ("high", 4), ("low", 5)):
        placed = r.select("src", "dst", r[name].cast("int").alias("shard"))
        assert rep.replication(rep.build(placed, 3, home)).first().mirrors == mirrors


def test_toy_pagerank(spark, toy):
    for e in ("adaptive", "uniform", "dataflow", "bsp", "ghost"):
        ranks = {r.id: r.rank for r in al.pagerank(toy, 10, e, 3, 3, fixed=False).collect()}
        assert ranks[1] == pytest.approx(2.2916874708423776, abs=1e-12)
        assert ranks[4] == pytest.approx(2.190446470225173, abs=1e-12)


def test_every_cut_places_every_edge_once(spark):
    e = g.user_follow(spark, SF)
    edges = {(r.src, r.dst) for r in e.collect()}
    for name in ("random", "grid", "two_d", "edge", "low", "high", "hybrid", "hybrid_out", "oblivious", "coordinated", "greedy_hybrid", "stream_edge"):
        placed = cuts.partition(e, name, 6).collect()
        assert len(placed) == len(edges) and {(r.src, r.dst) for r in placed} == edges
        assert all(0 <= r.shard < 6 for r in placed), name


def test_low_vertices_keep_in_edges_together(spark):
    e = g.zipf(spark, SF)
    placed = cuts.hybrid_cut(e, 6, 20)
    high = {r.id for r in deg.high_ids(e, 20).collect()}
    at = defaultdict(set)
    for r in placed.collect():
        at[r.dst].add(r.shard)
    assert all(len(s) == 1 for v, s in at.items() if v not in high)


def test_grid_bound_and_fallback(spark):
    e = g.user_follow(spark, SF)
    r, c = cuts.near_square(48)
    n = rep.build(cuts.grid_cut(e, 48), 48).groupBy("v").count().collect()
    assert max(x["count"] for x in n) <= r + c - 1 + 1
    with pytest.raises(ValueError):
        cuts.grid_cut(e, 47)
    assert cuts.grid_cut(e, 47, "pad").where("shard >= 47").count() == 0


def test_sequential_greedy_reference():
    placed = greedy.greedy_sequential([(1, 2), (1, 3), (4, 5), (2, 3)], 2)
    assert placed == [0, 0, 1, 0]


def test_greedy_hybrid_keeps_balance(spark):
    e = g.zipf(spark, SF)
    rho = rep.balance(cuts.partition(e, "greedy_hybrid", 6), 6).first().rho
    assert rho < 1.6


def test_messages(spark):
    assert rep.low_messages("in", "out") == 1 and rep.low_messages("out", "none") == 1
    assert rep.low_messages("none", "all") == 2 and rep.low_messages("all", "all") == 4
    assert engine.kind(al.pagerank_program(True)) == "natural"


def ancestors(plan: str, of: str) -> list[list[str]]:
    """For each node of a printed plan that begins with ``of``, the nodes above it."""
    stack, found = [], []
    for line in plan.splitlines():
        body = line.lstrip(" :+-")
        depth = len(line) - len(body)
        while stack and stack[-1][0] >= depth:
            stack.pop()
        if body.startswith(of) and not any(b.startswith("InMemoryRelation") for _, b in stack):
            found.append([b for _, b in stack])
        stack.append((depth, body))
    return found


@pytest.mark.parametrize("name", ["adaptive", "uniform", "bsp", "ghost"])
def test_edges_stay_in_their_cells(spark, name):
    """The plan of a round: cached edges meet values and are summed without an exchange; the
    adaptive engine's whole sums meet the state without one too."""
    e, program = g.zipf(spark, SF), al.pagerank_program(True)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        with engine.co_partitioned(spark):
            placed = engine.placed_for(e, program, name, 6, 5, None, None)
            state = engine.enter(placed, al.out_degrees(e).withColumn("value", F.lit(al.UNIT).cast("long")))
            plan = engine.with_sums(placed, program, state)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        placed.release()
    scans = ancestors(plan, "InMemoryTableScan")
    assert len(scans) == {"adaptive": 2}.get(name, 1) and "SortMergeJoin" in plan
    first = [next((k for k, b in enumerate(reversed(above)) if b.startswith("Exchange")), None) for above in scans]
    for above, k in zip(scans, first, strict=True):
        below = list(reversed(above))[:k]
        assert any(b.startswith("SortMergeJoin") for b in below)  # edges met values before anything travelled
        assert name == "bsp" or any(b.startswith("HashAggregate") for b in below)  # and were summed
    assert (None in first) == (name in ("adaptive", "ghost"))


def test_whole_sums_of_any_cut(spark):
    """The adaptive engine over placements that are not its own, and with elected masters."""
    e = g.zipf(spark, SF)
    want = {tuple(r) for r in al.pagerank(e, 3, "dataflow").collect()}
    for method in ("random", "grid", "greedy_hybrid"):
        placed, masters = cuts.partition_and_masters(e, method, 6)
        placed = placed.persist()
        assert {tuple(r) for r in al.pagerank(e, 3, "adaptive", 6, placement=placed, masters=masters).collect()} == want, method


def test_programs_over_engines_and_directions(spark):
    e = g.user_follow(spark, SF)
    source = 7 * g.KIND
    want = {tuple(r) for r in al.sssp(e, source, engine="dataflow").vertices.collect()}
    labels = {tuple(r) for r in al.components_label(e, engine="dataflow").vertices.collect()}
    back = engine.Program("out", "none", lambda: F.col("value"), F.max, F.max, lambda old, acc: F.greatest(old, acc))
    both = engine.Program("all", "all", lambda: F.lit(1).cast("long"), F.sum, F.sum, lambda old, acc: F.coalesce(acc, F.lit(0)).cast("long"))
    state = deg.vertices(e).withColumn("value", F.col("id"))
    most = {tuple(r) for r in engine.run(e, back, state, 2, "dataflow").vertices.collect()}
    degrees = {tuple(r) for r in engine.run(e, both, state, 1, "dataflow").vertices.collect()}
    assert engine.kind(back) == "inverse" and engine.kind(both) == "other"
    for name in ("adaptive", "uniform", "bsp", "ghost"):
        assert {tuple(r) for r in al.sssp(e, source, engine=name, p=6, theta=20).vertices.collect()} == want, name
        assert {tuple(r) for r in al.components_label(e, engine=name, p=6, theta=20).vertices.collect()} == labels, name
        assert {tuple(r) for r in engine.run(e, back, state, 2, name, 6, 20).vertices.collect()} == most, name
        assert {tuple(r) for r in engine.run(e, both, state, 1, name, 6, 20).vertices.collect()} == degrees, name


def test_traffic_counts_rows_that_cross(spark):
    e = g.user_follow(spark, SF)
    state = al.out_degrees(e).withColumn("value", F.lit(al.UNIT).cast("long"))
    n = {name: engine.traffic(e, al.pagerank_program(True), state, name, 6) for name in engine.ENGINES}
    cut_edges = e.where(vertex_hash(F.col("src"), 6) != vertex_hash(F.col("dst"), 6)).count()
    assert n["bsp"] == {"values": 0, "sums": cut_edges} and n["ghost"]["sums"] == 0
    total = {k: sum(v.values()) for k, v in n.items()}
    assert total["adaptive"] <= total["uniform"] and total["adaptive"] < total["bsp"]


def test_masters_of_greedy_cuts_stand_where_their_edges_are(spark):
    e = g.zipf(spark, SF)
    placed, masters = cuts.partition_and_masters(e, "greedy_hybrid", 6)
    placed = placed.persist()
    with_own, by_hash = (rep.replication(rep.build(placed, 6, m)).first()["lambda"] for m in (masters, None))
    assert with_own < by_hash
    low = deg.degrees(e).where(f"deg <= {deg.default_theta(6)}")
    home = {r.v: r.shard for r in masters.collect()}
    assert all(home[r.dst] == r.shard for r in placed.join(low, placed["dst"] == low["id"]).select("dst", "shard").collect())


def test_layout_numbers_each_shard(spark):
    e = g.user_follow(spark, SF)
    r = rep.build(cuts.hybrid_cut(e, 4, 5), 4)
    rows = layout.locality_layout(r, deg.classify(e, 5), 4).collect()
    by = defaultdict(list)
    for x in rows:
        by[x.shard].append((x.local_id, x.zone))
    for ids in by.values():
        ids.sort()
        assert [i for i, _ in ids] == list(range(len(ids))) and [z for _, z in ids] == sorted(z for _, z in ids)


def test_engines_agree(spark):
    e = g.zipf(spark, SF)
    want = {tuple(r) for r in al.pagerank(e, 4, "dataflow").collect()}
    for name in ("adaptive", "uniform", "bsp", "ghost"):
        assert {tuple(r) for r in al.pagerank(e, 4, name, 6, 5).collect()} == want, name


def test_dynamic_pagerank_has_the_same_fixed_point(spark):
    e = g.user_item(spark, SF)
    a = {r.id: r.rank for r in al.pagerank_tol(e, 1e-9)[0].collect()}
    b, history = al.pagerank_delta(e, 1e-9)
    b = {r.id: r.rank for r in b.collect()}
    assert a.keys() == b.keys() and all(abs(a[v] - b[v]) < 1e-5 for v in a) and history[-1] == 0


def test_components_agree(spark):
    for name in ("turn_chain", "page_link"):
        e = g.GRAPHS[name](spark, SF)
        a = {tuple(r) for r in al.components_label(e).vertices.collect()}
        b = {tuple(r) for r in al.components_jump(e).vertices.collect()}
        assert a == b


def test_coloring_is_proper_and_sync_is_not(spark):
    e = g.vec_knn(spark, SF)
    colours, _ = al.coloring(e)
    at = {r.id: r.colour for r in colours.collect()}
    assert all(at[r.src] != at[r.dst] for r in e.collect())
    assert all(x > 0 for x in al.coloring_sync(g.user_follow(spark, SF), 3))


def test_diameter_estimates_exact_counts(spark):
    e = g.user_follow(spark, SF)
    exact = dict(al.bfs_pairs(e))
    got = dict(al.diameter(e, 64))
    top = max(exact)
    assert abs(got[max(got)] - exact[top]) / exact[top] < 4 * 0.78 / math.sqrt(64)


def test_diameter_and_coloring_on_engines_and_cuts(spark, toy):
    curve = al.diameter(toy, 8, p=3, theta=3)
    assert len(curve) > 2
    colours = {tuple(r) for r in al.coloring(toy)[0].collect()}
    placed, masters = (cut(x) for x in cuts.partition_and_masters(toy, "greedy_hybrid", 3))
    for how in ({"theta": 3}, {"placement": placed, "masters": masters}, {"engine": "bsp"}):
        got = al.diameter(toy, 8, p=3, **how)
        assert [h for h, _ in got] == [h for h, _ in curve] and [n for _, n in got] == pytest.approx([n for _, n in curve]), how
        assert {tuple(r) for r in al.coloring_engine(toy, p=3, **how)[0].collect()} == colours, how


def test_coloring_by_an_engine_is_the_same(spark):
    e = g.page_link(spark, SF)
    assert {tuple(r) for r in al.coloring_engine(e, p=4, theta=2)[0].collect()} == {tuple(r) for r in al.coloring(e)[0].collect()}


@pytest.mark.parametrize("alone", [-1, 300, 10**6])
def test_coloring_reads_its_graph_once_and_sends_colours_down(spark, monkeypatch, alone):
    monkeypatch.setattr(al, "ALONE", alone)
    read = spark.sparkContext.accumulator(0)

    def counted(batches):
        for x in batches:
            read.add(x.num_rows)
            yield x

    rows = [(a, b) for a in range(40) for b in range(a) if (a * 31 + b * 17) % 23 < 3]
    e = spark.createDataFrame(rows, "src long, dst long").mapInArrow(counted, "src long, dst long")
    colours, history = al.coloring(e)
    assert read.value == len(rows)
    near = defaultdict(set)
    for a, b in rows:
        near[a].add(b), near[b].add(a)
    mix = {r.id: r.h for r in spark.range(40).select("id", F.xxhash64("id").alias("h")).collect()}
    rank, want, left = {v: (len(n), mix[v], v) for v, n in near.items()}, {}, []
    while len(want) < len(near):
        ready = [v for v in near if v not in want and all(u in want for u in near[v] if rank[u] > rank[v])]
        want |= {v: min(set(range(41)) - {want[u] for u in near[v] if u in want}) for v in ready}
        left.append(len(near) - len(want))
    assert {tuple(r) for r in colours.collect()} == set(want.items()) and history == left


@pytest.mark.parametrize("size", [7, 64, 4096])
def test_exact_pairs_are_counted_not_held(spark, monkeypatch, size):
    monkeypatch.setattr(al, "SOURCES", size)
    monkeypatch.setattr(al, "STEP", 5)
    # a path, a star, a cycle, a loop and edges twice
    rows = [(k, k + 1) for k in range(12)] + [(50, 60 + k) for k in range(9)] + [(k, 100 + (k - 99) % 5) for k in range(100, 105)] + [(3, 3), (0, 1)]
    out = defaultdict(set)
    for a, b in rows:
        out[a].add(b)
    near = {v: {v} for e in rows for v in e}
    want = [sum(map(len, near.values()))]
    while (more := {v: s.union(*(out[u] for u in s)) for v, s in near.items()}) != near:
        near = more
        want.append(sum(map(len, near.values())))
    held = []
    monkeypatch.setattr(al, "cut", lambda df: held.append(cut(df)) or held[-1])
    e = spark.createDataFrame(rows, "src long, dst long")
    assert al.bfs_pairs(e) == list(enumerate(want))
    assert max(df.count() for df in held) == len(near)  # no frame of pairs
    assert al.bfs_pairs(e, 3) == list(enumerate(want[:4]))
    assert al.bfs_pairs(e.limit(0)) == [(0, 0)]


def test_sketches_of_an_empty_graph(spark):
    empty = spark.createDataFrame([], "src long, dst long")
    assert al.diameter(empty, 4, p=2)[0] == (0, 0.0)
    assert al.coloring_engine(empty, p=2)[0].count() == 0


def test_factors_get_better_with_d(spark):
    rows = {r.d: r.rmse for r in catalogue._rmse_by_d(spark, SF, lambda r, k: al.als(r, k, 6, 1e-3)).collect()}
    assert rows[1] > rows[3] > rows[6]


def test_theory_matches_the_published_points():
    n = 10_000_000
    assert theory.exp_grid(n, 2.2, 100) == pytest.approx(5.76, abs=0.02)
    assert theory.exp_grid(n, 1.8, 100) == pytest.approx(18.54, abs=0.02)
    assert theory.exp_hybrid(n, 2.2, 100, 100) == pytest.approx(3.55, abs=0.02)
    assert theory.exp_hybrid(n, 1.8, 100, 100) == pytest.approx(6.59, abs=0.02)
    assert theory.exp_random(10_000, 2.0, 48) >= theory.exp_hybrid(10_000, 2.0, 48, 100)


@pytest.mark.parametrize("n, p, block", [(150, 48, 64), (2 * g.STEP, 6, 1000)])  # the second ring falls apart
def test_cuts_of_arcs_are_cuts_of_edges(spark, n, p, block):
    found = {tuple(r) for r in arcs.power_law_cuts(spark, n, (1.8, 2.2), catalogue.HASH_CUTS, p, block).collect()}
    assert found == {(*r, a) for a in (1.8, 2.2) for r in catalogue.lambda_table(spark, g.zipf_generated(spark, n, a), catalogue.HASH_CUTS, p).collect()}


@pytest.mark.parametrize("name, p", [("w03_power_law_48", 48), ("w06_power_law_6", 6)])
def test_hash_cuts_by_exponent_make_no_table_of_edges(spark, monkeypatch, name, p):
    want = {tuple(r) for r in catalogue.lambda_table(spark, g.zipf_generated(spark, 1500, 2.2), catalogue.HASH_CUTS, p).collect()}
    monkeypatch.delattr(g, "zipf_generated")
    rows = registry.queries()[name](spark, SF).collect()
    assert len(rows) == 15 and {tuple(r)[:-1] for r in rows if r.alpha == 2.2} == want


@pytest.mark.parametrize("n, block", [(150, 64), (1500, 512), (2 * g.STEP, 1000)])
def test_sweeps_of_arcs_are_sweeps_of_edges(spark, n, block):
    thetas, alphas = (0, 2, 10, 50), (1.8, 2.2)
    found = {tuple(r) for r in sweeps.theta_sweeps(spark, n, alphas, thetas, (48, 6), block).collect()}
    want = set()
    for a in alphas:
        for b in alphas:
            e = cut(g.zipf2_generated(spark, n, a, b))
            want |= {(a, b, p, r.theta, r.replicas) for p in (48, 6) for r in catalogue.theta_sweep(spark, e, p, thetas).collect()}
    assert len(want) == 32 and found == want


def test_theta_pairs_make_no_table_of_edges(spark, monkeypatch):
    e = cut(g.zipf2_generated(spark, 150, 1.8, 2.1))
    thetas = (0, 10, 20, 50, 100, 200, 500)
    want = {(p, 1.8, 2.1, *catalogue._band(catalogue.theta_sweep(spark, e, p, thetas)).first()) for p in (48, 6)}
    monkeypatch.delattr(g, "zipf_generated")
    rows = {tuple(r) for r in registry.queries()["w16_theta_pairs"](spark, SF).collect()}
    assert len(rows) == 50 and {r for r in rows if r[1:3] == (1.8, 2.1)} == want


@pytest.mark.parametrize("p", [7, 70])
def test_coordinated_cut_follows_its_rule(spark, p):
    rows = [(r.src, r.dst) for r in g.zipf_generated(spark, 60, 1.8).collect()]
    e = spark.createDataFrame(rows, "src long, dst long")
    mix = {(r.src, r.dst): (r.b, r.m) for r in e.select("src", "dst", F.expr("pmod(xxhash64(src, dst), 4)").alias("b"), F.expr(f"transform(sequence(0, {p - 1}), s -> pmod(xxhash64(src, dst, s), 1048576))").alias("m")).collect()}
    at, load, want, share = defaultdict(set), [0] * p, {}, max(1.0, len(rows) / (4 * p))
    for b in range(4):
        left = defaultdict(int)
        for x in rows:
            for v in x:
                left[v] += mix[x][0] >= b
        now = {}
        for s, d in (x for x in rows if mix[x][0] == b):
            among = at[s] & at[d] or ((at[s] if left[s] >= left[d] else at[d]) if at[s] and at[d] else at[s] or at[d]) or range(p)
            now[s, d] = min(among, key=lambda k: (load[k] / share + mix[s, d][1][k] / 2**20, k))
        for (s, d), k in now.items():
            at[s].add(k), at[d].add(k)
            load[k] += 1
        want |= now
    assert shards(greedy.coordinated_cut(e, p, 4)) == want


def test_coordinated_cut_joins_no_edges(spark, monkeypatch):
    plans = []
    monkeypatch.setattr(greedy, "cut", lambda df: plans.append(df._jdf.queryExecution().optimizedPlan().toString()) or cut(df))
    e = g.zipf_generated(spark, 300, 1.8)
    assert greedy.coordinated_cut(e, 6, 3).count() == e.count()
    assert len(plans) == 5 and not any("Join" in x for x in plans)  # edges stay in their slices


@pytest.mark.parametrize("p", [7, 70])
def test_oblivious_cut_follows_its_rule(spark, p):
    rows = [(r.src, r.dst) for r in g.zipf_generated(spark, 700, 1.8).collect()] + [(-5, 2), (2, -5)]
    e = spark.createDataFrame(rows, "src long, dst long")
    mix = {(r.src, r.dst): (r.loader, r.order) for r in e.select("src", "dst", F.expr("pmod(xxhash64(src, dst), 3) as loader"), F.expr("xxhash64(dst, src) as order")).collect()}
    want = {}
    for k in range(3):
        mine = sorted((x for x in rows if mix[x][0] == k), key=lambda x: (mix[x][1], x))
        want |= dict(zip(mine, greedy.greedy_sequential(mine, p), strict=True))
    assert shards(greedy.oblivious_cut(e, p, 3)) == want


@pytest.mark.parametrize("p", [6, 70])
def test_cuts_are_measured_in_one_pass(spark, p):
    e = g.zipf_generated(spark, 300, 2.0)
    for name in ("random", "greedy_hybrid"):
        placed, masters = cuts.partition_and_masters(e, name, p)
        one = rep.replication(rep.build(placed, p, masters)).join(rep.balance(placed, p)).select("vertices", "replicas", "mirrors", "lambda", "rho")
        assert rep.measured(placed, p, masters).collect() == one.collect()
    none = cuts.random_cut(e.limit(0), p)
    assert tuple(rep.measured(none, p).first()) == (None, 0, None, None, None)


@pytest.mark.parametrize("n", [150, 2 * g.STEP, 3 * g.PIECE])
def test_generated_edges_are_distinct_as_dealt(spark, n):
    rows = [(r.id, (r.start + k * g.STEP) % n) for r in g.power_law(spark, n, 1.9).collect() for k in range(1, r.deg + 1)]
    want = {(other, v) for v, other in rows if v != other}
    found = [tuple(r) for r in g.zipf_generated(spark, n, 1.9).collect()]
    assert len(found) == len(want) and set(found) == want
    assert "Exchange" not in g.zipf_generated(spark, n, 1.9)._jdf.queryExecution().executedPlan().toString()
    assert {tuple(r) for r in packed.keep(g.zipf_generated(spark, n, 1.9)).collect()} == want


def test_graphs_are_cut_side_by_side(spark):
    each = [g.zipf_generated(spark, 200, a) for a in (1.8, 2.2)]
    both = each[0].withColumn("graph", F.lit(0)).union(each[1].withColumn("graph", F.lit(1)))
    methods = ("oblivious", "coordinated", "greedy_hybrid")
    want = {(*r, k) for k, e in enumerate(each) for r in catalogue.lambda_table(spark, e, methods, 6, batches=3).collect()}
    assert {tuple(r) for r in catalogue.lambda_table(spark, both, methods, 6, batches=3).collect()} == want and len(want) == 6


def test_all_cuts_by_exponent(spark, monkeypatch):
    monkeypatch.setattr(catalogue, "ALPHAS", (2.2,))
    monkeypatch.setattr(catalogue, "ALL_CUTS", ("random", "oblivious", "grid", "hybrid"))  # the other two are slow on small graphs
    table, made = catalogue.lambda_table, []
    want = {(*r, 2.2) for r in table(spark, g.zipf_generated(spark, 1500, 2.2), catalogue.ALL_CUTS, 48, batches=8).collect()}
    monkeypatch.setattr(catalogue, "lambda_table", lambda s, e, methods, *a, **b: made.extend(methods) or table(s, e, methods, *a, **b))
    assert {tuple(r) for r in registry.queries()["w03_power_law_all"](spark, SF).collect()} == want
    assert made == ["oblivious"]  # hash cuts come from arcs


def test_empty_and_single_edge_graphs(spark):
    empty = spark.createDataFrame([], "src long, dst long")
    for name in ("random", "grid", "hybrid", "low"):
        assert cuts.partition(empty, name, 6).count() == 0
    assert al.pagerank(empty, 2, "adaptive", 4, 2).count() == 0
    one = spark.createDataFrame([(1, 2)], "src long, dst long")
    assert al.components_jump(one).vertices.where("value = 1").count() == 2


def test_common_neighbours_of_all_suppliers(spark, tmp_path):
    rows = [(k % 13, (k * k + 3 * k) % 37) for k in range(400)]
    spark.createDataFrame(rows, "l_partkey long, l_suppkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    parts = defaultdict(set)
    for part, supplier in rows:
        parts[3 * g.KIND + supplier].add(part)
    want = {(a, b, len(parts[a] & parts[b])) for a in parts for b in parts if a < b and parts[a] & parts[b]}
    assert {tuple(r) for r in registry.queries()["join_common_neighbours"](spark, str(tmp_path)).collect()} == want
    assert max(b for _, b, _ in want) >= 3 * g.KIND + 10


def test_posexplode_of_all_lines(spark, tmp_path):
    rows = [(1, "a\nb\n\nc\nd\n"), (2, ""), (3, None), (4, "\n".join(map(str, range(50))))]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    want = {(i, k, hashlib.md5(line.encode()).hexdigest()) for i, t in rows if t is not None for k, line in enumerate(t.split("\n"))}
    got = registry.queries()["fn_posexplode"](spark, str(tmp_path)).collect()
    assert len(got) == len(want) == 57 and {tuple(r) for r in got} == want


def test_sessions_are_not_held_by_the_driver(spark, duck):
    before = {t.name for t in spark.catalog.listTables()}
    df = registry.queries()["stream_degree_session"](spark, SF)
    assert {t.name for t in spark.catalog.listTables()} == before  # a table in the driver's memory has a view
    want = duck.execute(registry.oracle_sql()["stream_degree_session"]).fetchall()
    assert {(r.src, r.sessions, r.n) for r in df.collect()} == set(want)


def test_nearest_vectors_of_blocks(spark, tmp_path, monkeypatch):
    """Blocks smaller than the labels, copies, ties, nulls, lengths that differ and large numbers."""
    draw = random.Random(7)
    rows = [(i, i % 2, [draw.randrange(-3, 4) / 1024 for _ in range(3)]) for i in range(60)]
    rows += [(100 + i, 1, [2.0, 2.0, 2.0]) for i in range(9)] + [(120, 0, None), (121, 0, [1.0, None, 2.0]), (122, 0, [1.0, 2.0]), (123, None, [1.0] * 3), (124, 5, [1.0] * 3)]
    rows += [(200 + i, 7, [float(2**19 + i), -1.0, 0.5]) for i in range(7)]
    spark.createDataFrame(rows, "vec_id long, label int, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    v = [(i, label, None if x is None or None in x else [math.floor(y * 1024) for y in x]) for i, label, x in rows if label is not None]
    want = set()
    for i, label, x in v:
        score = lambda y: None if x is None or y is None or len(x) != len(y) else sum(p * q for p, q in zip(x, y))  # noqa: B023, B905, E731
        near = sorted((s is None, -(s or 0), j) for j, other, y in v if j != i and other == label for s in (score(y),))
        want |= {(13 * g.KIND + i, 13 * g.KIND + j) for _, _, j in near[:5]}
    for size in (4, 4096):
        # tasks see a copy of the module, so the size goes with the plan
        monkeypatch.setattr(g, "VECTORS", size)
        df = g.vec_knn(spark, str(tmp_path))
        assert "FlatMapCoGroupsInArrow" in df._jdf.queryExecution().executedPlan().toString()  # no row for each pair
        assert {tuple(r) for r in df.collect()} == want, size


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize(("name", "source"), [("low_message_matrix", "lineitem"), ("toy_cuts", "pages"), ("udtf_grid_cells", "supplier"), ("w08_worked_example", "pages")])
def test_twins_that_read_a_table(spark, duck, name, source):
    df = registry.queries()[name](spark, SF)
    assert any(f.endswith(f"/{source}.parquet") for f in df.inputFiles())
    got = duck.execute(registry.oracle_sql()[name])
    names = [x[0] for x in got.description]
    rows = lambda found, cols: sorted(repr([round(r[cols.index(c)], 5) if isinstance(r[cols.index(c)], float) else r[cols.index(c)] for c in sorted(cols)]) for r in found)
    assert sorted(df.columns) == sorted(names) and rows(df.collect(), df.columns) == rows(got.fetchall(), names)


@pytest.mark.parametrize("name", ["theory_curves", "theory_l447"])
def test_theory_of_given_graphs(spark, duck, monkeypatch, name):
    read = set()
    monkeypatch.setattr(catalogue, "cut", lambda df: read.update(f.rsplit("/", 1)[-1] for f in df.inputFiles()) or cut(df))
    df = registry.queries()[name](spark, SF)
    assert "lineitem.parquet" in read
    got = duck.execute(registry.oracle_sql()[name])
    names = [x[0] for x in got.description]
    rows = lambda found, cols: sorted(repr([round(r[cols.index(c)], 5) if isinstance(r[cols.index(c)], float) else r[cols.index(c)] for c in sorted(cols)]) for r in found)
    assert sorted(df.columns) == sorted(names) and rows(df.collect(), df.columns) == rows(got.fetchall(), names)


def test_rmse_is_of_given_ratings(spark, monkeypatch):
    met = []
    fit = lambda r, k: met.append({tuple(x) for x in r.collect()}) or al.sgd(r, k, 2)
    rows = catalogue._rmse_by_d(spark, SF, fit).collect()
    assert [r.d for r in rows] == [1, 3, 6] and met[0] == {tuple(x) for x in g.event_ratings(spark, SF).collect()}


@pytest.mark.parametrize("name", ["graph_commerce", "graph_zipf2", "cut_hybrid_48", "cut_grid_48", "lambda_all_cuts", "pagerank_10", "layout_local_ids", "msgs_by_engine", "agg_cube_kind_class", "join_asof_event", "stream_degree_session", "stream_late_drop", "msgs_dia", "join_common_neighbours", "fn_posexplode", "sql_recursive_reach", "udf_arrow_solve", "src_saved_partition"])
def test_sql_twins(spark, duck, name):
    df = registry.queries()[name](spark, SF)
    got = duck.execute(registry.oracle_sql()[name])
    names = [x[0] for x in got.description]
    key = lambda rows, cols: sorted((repr(tuple(round(r[cols.index(c)], 6) if isinstance(r[cols.index(c)], float) else r[cols.index(c)] for c in sorted(cols))) for r in rows))
    assert key(df.collect(), df.columns) == key(got.fetchall(), names)
