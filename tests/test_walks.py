import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from streamwalk.functions.coins import coin, coin_py
from streamwalk.operators import batch, distributions, walks
from streamwalk.operators.network import draw_reservoir, draw_scan, intervals, prepare
from streamwalk.plans import cost
from streamwalk.sources.graphs import EdgeStream, graph
from tests import reference

WALK = "walk_id long, start long"


def stream(spark, edges, **options):
    return EdgeStream(spark.createDataFrame([(a, b, m) for a, b, m in edges], "src long, dst long, mult long"), **options)


@pytest.fixture(scope="module")
def cliques(spark, sf_dir):
    return prepare(graph(spark, sf_dir, "region_cliques"))


@pytest.fixture(scope="module")
def table(cliques):
    return reference.slots([(r.src, r.dst, r.mult) for r in cliques.g.edges.collect()])


def path_of(steps):
    out = {}
    for r in steps.collect():
        out.setdefault(r.walk_id, {})[r.step] = r.node
    return {w: [p[i] for i in sorted(p)] for w, p in out.items()}


def test_coin_is_the_same_everywhere(spark):
    got = spark.range(5).select(coin(3, "hop", phase=1, walk=2, node=F.col("id"), ordinal=4, step=5).alias("u")).collect()
    assert [r.u for r in got] == [coin_py(3, "hop", phase=1, walk=2, node=i, ordinal=4, step=5) for i in range(5)]


def test_naive_walk_equals_reference(spark, cliques, table):
    got = walks.naive_walk(cliques, spark.createDataFrame([(1, 0), (2, 7)], WALK), 20, seed=3).collect()
    assert {r.walk_id: list(r.path) for r in got} == {w: reference.naive(table, w, s, 20, 3) for w, s in ((1, 0), (2, 7))}


@pytest.mark.parametrize("alpha,refill,l", [(1.0, False, 30), (0.4, False, 30), (0.4, True, 30)])
def test_stitched_walk_equals_reference(spark, cliques, table, alpha, refill, l):
    starts = [(1, 0), (2, 12)] if not refill else [(1, 0)]
    w = cost.plan_params(l, alpha)[1]
    x = walks.run_walks(cliques, spark.createDataFrame(starts, WALK), l, alpha, seed=5, refill=refill)
    state = {r.walk_id: r for r in x.collect()}
    paths = path_of(walks.reconstruct(cliques, x, w, seed=5))
    for walk, start in starts:
        path, spent, rounds = reference.stitched(table, walk, start, l, alpha, 5, refill)
        assert paths[walk] == path and list(state[walk].spent) == spent and state[walk].rounds == rounds and state[walk].len == l


def test_reference_walk_has_the_right_law(table):
    """The method itself: endpoints of stitched walks against the matrix power."""
    l, trials, n = 20, 3000, 25
    a = np.zeros((n, n))
    for v, to in table.items():
        for t in to:
            a[v, t] += 1 / len(to)
    exact = np.linalg.matrix_power(a, l)[0]
    for alpha, refill in ((1.0, False), (0.5, False), (0.5, True)):
        ends = np.bincount([reference.stitched(table, 1, 0, l, alpha, seed, refill)[0][-1] for seed in range(trials)], minlength=n) / trials
        assert np.abs(ends - exact).sum() < 2.2 * math.sqrt(2 * n / (math.pi * trials))


def test_partitions_and_seeds(spark, cliques):
    starts = spark.createDataFrame([(1, 0), (2, 12)], WALK)
    one = path_of(walks.steps_of(walks.naive_walk(cliques, starts.repartition(5), 10, seed=1)))
    assert one == path_of(walks.steps_of(walks.naive_walk(cliques, starts.coalesce(1), 10, seed=1))) != path_of(walks.steps_of(walks.naive_walk(cliques, starts, 10, seed=2)))


def test_lengths_zero_and_one(spark, cliques):
    starts = spark.createDataFrame([(1, 3)], WALK)
    for l in (0, 1):
        r = walks.run_walks(cliques, starts, l, 1.0).first()
        assert r.len == l
    assert cost.plan_params(1, 1.0) == (1, 1)
    with pytest.raises(ValueError):
        cost.plan_params(100, 0.001)


def test_multi_edges_loops_and_sinks(spark):
    net = prepare(stream(spark, [(0, 1, 3), (0, 2, 1), (1, 0, 1), (2, 0, 1)]))
    ends = walks.naive_walk(net, spark.createDataFrame([(i, 0) for i in range(2000)], WALK), 1, seed=1).select(F.element_at("path", -1).alias("e")).groupBy("e").count()
    share = {r.e: r["count"] / 2000 for r in ends.collect()}
    assert abs(share[1] - 0.75) < 0.05
    loop = prepare(stream(spark, [(0, 0, 1)]))
    assert set(walks.naive_walk(loop, spark.createDataFrame([(1, 0)], WALK), 5).first().path) == {0}
    sink = [(0, 1, 1)]
    assert list(walks.naive_walk(prepare(stream(spark, sink)), spark.createDataFrame([(1, 0)], WALK), 3).first().path) == [0, 1, 1, 1]
    with pytest.raises(ValueError):
        prepare(stream(spark, sink, sink_policy="error"))
    jumps = walks.naive_walk(prepare(stream(spark, sink, sink_policy="reset")), spark.createDataFrame([(i, 0) for i in range(400)], WALK), 2, seed=4)
    assert 0.35 < jumps.where("element_at(path, -1) = 0").count() / 400 < 0.65


def test_slots_cover_each_node_once(spark):
    net = prepare(stream(spark, [(0, d, 1 + d % 3) for d in range(1, 60)] + [(5, 0, 2)]))
    got = sorted((r.lo, r.hi) for r in intervals(net.g).where("src = 0").collect())
    assert got[0][0] == 0 and all(a[1] == b[0] for a, b in zip(got, got[1:])) and got[-1][1] == net.nodes.where("node = 0").first().out_w
    assert net.slots.where("src = 0").select("slot").distinct().count() == got[-1][1]


def test_draw_strategies_follow_weights(spark):
    g = stream(spark, [(0, 1, 3), (0, 2, 1)])
    for drawn in (draw_scan(g, spark.createDataFrame([(0, k) for k in range(2000)], "node long, k int"), seed=2), draw_reservoir(g, 2000, seed=2)):
        rows = drawn.collect()
        assert len(rows) == 2000 and abs(sum(r.dst == 1 for r in rows) / 2000 - 0.75) < 0.05


def test_batches(spark, sf_dir):
    for method in ("use_probability", "use_count"):
        net = prepare(graph(spark, sf_dir, "region_cliques"))
        x, use = batch.batch_walks(net, 0, 12, 20, 1.0, method=method, seed=2)
        w = cost.plan_params(12, 1.0)[1]
        assert x.where("len = 12").count() == 20 and batch.use_budget(use, 12, w).first().ok and net.ledger.shortages == 0
        assert len(net.ledger.phases) == cost.phases(20, 25) or len(net.ledger.phases) >= 2


def test_starts_follow_a_distribution(spark):
    dist = spark.createDataFrame([(1, 0.5), (2, 0.25), (3, 0.25), (4, 0.0)], "node long, p double")
    got = {r.start: r["count"] for r in batch.starts_from(dist, 4000, seed=1).groupBy("start").count().collect()}
    assert sum(got.values()) == 4000 and abs(got[1] / 4000 - 0.5) < 0.04 and 4 not in got


def test_power_keeps_mass_and_stationary(spark, sf_dir, cliques):
    pi = distributions.stationary(cliques)
    assert distributions.l1_distance(distributions.power_distribution(cliques, pi, 5), pi) < 1e-9
    for policy, beta in (("self_loop", 0.0), ("reset", 0.0), ("reset", 0.15), ("self_loop", 0.15)):
        net = prepare(graph(spark, sf_dir, "page_links", sink_policy=policy, reset=beta))
        assert abs(distributions.power_distribution(net, distributions.uniform(net), 3).agg(F.sum("p")).first()[0] - 1) < 1e-9


def test_draws_read_two_rows_an_edge_at_most(spark):
    """A row for each repeat made every step read all of them."""
    often = [(0, 1, 700_000), (0, 2, 3), (0, 3, 300_000), (1, 0, 5), (2, 0, 1), (2, 3, 1), (3, 0, 1_000_000)]
    net = prepare(stream(spark, often))
    assert net.runs.count() <= 2 * len(often)
    got = {r.walk_id: r.path for r in walks.naive_walk(net, spark.createDataFrame([(i, 0) for i in range(1, 30)], WALK), 6, seed=2).collect()}
    table = reference.slots(often)
    assert all(got[i] == reference.naive(table, i, 0, 6, 2) for i in got) and len(got) == 29


def test_batches_in_one_task_are_the_same(spark, sf_dir):
    """State and ledger of a small graph's batches, whether Spark deals them out or one task takes them."""
    sinks = stream(spark, [(0, 1, 3), (0, 2, 1), (1, 0, 2), (1, 3, 1), (3, 0, 1)], sink_policy="reset", reset=0.1)
    for g, l, k, alpha in ((graph(spark, sf_dir, "region_cliques"), 7, 12, 1.0), (graph(spark, sf_dir, "region_cliques"), 9, 12, 0.5), (sinks, 5, 8, 1.0)):
        net, one = prepare(g), prepare(g)
        want = batch.batch_walks(net, 0, l, k, alpha, seed=3)[0]
        assert batch.one_task_suffices(one, l, k, alpha)
        got = batch.batch_walks_in_one(one, 0, l, k, alpha, seed=3)
        assert got.columns == want.columns and sorted(got.collect(), key=lambda r: r.walk_id) == sorted(want.collect(), key=lambda r: r.walk_id)
        assert (one.ledger.entries, one.ledger.rounds, one.ledger.phases, one.ledger.shortages) == (net.ledger.entries, net.ledger.rounds, net.ledger.phases, net.ledger.shortages)
    assert not batch.one_task_suffices(net, 4096, 10**6)


def test_small_searches_take_few_jobs(spark, sf_dir, cliques):
    """Batches of stitched walks on 25 nodes were about 190 jobs for each length that was tried."""
    from streamwalk.operators import mixing_time

    before = len(spark.sparkContext.statusTracker().getJobIdsForGroup(None))
    assert mixing_time.sample_at(cliques, 0, 3, 40, seed=2).count() == 40
    assert len(spark.sparkContext.statusTracker().getJobIdsForGroup(None)) - before < 20
