import math

import pytest

from streamwalk.operators import conductance, distributions, mixing_time, structure
from streamwalk.operators.network import prepare
from streamwalk.plans import cost
from streamwalk.plans.planner import choose_method, explain_plan, regime
from streamwalk.sources.graphs import EdgeStream, graph, nation_cycle


@pytest.fixture(scope="module")
def cliques(spark, sf_dir):
    return prepare(graph(spark, sf_dir, "region_cliques"))


def test_exact_mixing_times(cliques):
    point = distributions.point(cliques, 0)
    assert [distributions.exact_mixing_time(cliques, e, point) for e in (0.5, 0.1)] == [49, 141]
    assert distributions.exact_mixing_time(cliques, 0.5, point, lazy=True) == 98


def test_search_is_a_bisection():
    probes = []
    assert mixing_time.double_then_bisect(lambda l: l >= 37, 1000, probes) == 37 and len(probes) < 16
    assert mixing_time.double_then_bisect(lambda l: True, 10) == 0
    with pytest.raises(mixing_time.NotMixed):
        mixing_time.double_then_bisect(lambda l: False, 64)


def test_testers(cliques):
    pi = distributions.stationary(cliques)
    near = mixing_time.sample_at(cliques, pi, 0, 500, seed=1)
    far = mixing_time.sample_at(cliques, 0, 2, 500, seed=2, sampler="local")
    for stat in ("collision", "chi2", "plugin"):
        assert mixing_time.test_identity(near, pi, 0.5, stat).accept and not mixing_time.test_identity(far, pi, 0.5, stat).accept
    other = mixing_time.sample_at(cliques, pi, 0, 500, seed=3)
    for stat in ("collision", "plugin"):
        assert mixing_time.test_closeness(near, other, 0.5, stat).accept and not mixing_time.test_closeness(near, far, 0.5, stat).accept


def test_local_and_stitched_samplers_agree(spark, cliques):
    exact = distributions.power_distribution(cliques, distributions.point(cliques, 0), 6)
    k = 600
    for sampler, size in (("local", k), ("naive", k)):
        ends = mixing_time.sample_at(cliques, 0, 6, size, seed=4, sampler=sampler).withColumnRenamed("node", "pos")
        assert distributions.l1_distance(distributions.estimate_distribution(ends, size), exact) < 2.5 * math.sqrt(2 * 25 / (math.pi * size))


def test_guards(spark, sf_dir):
    assert structure.is_bipartite(graph(spark, sf_dir, "cust_part")) and not structure.is_bipartite(graph(spark, sf_dir, "nation_cycle"))
    even = prepare(EdgeStream(nation_cycle(spark, sf_dir, 24), directed=False))
    with pytest.raises(mixing_time.NotMixed):
        mixing_time.mixing_time(even, 0.5, 0, sampler="local")


def test_conductance(spark, cliques):
    two = prepare(EdgeStream(spark.createDataFrame([(a + o, b + o, 1) for o in (0, 3) for a in range(3) for b in range(3) if a != b] + [(2, 3, 1), (3, 2, 1)], "src long, dst long, mult long"), directed=False))
    assert abs(conductance.exact_conductance(two).first().phi - 1 / 7) < 1e-9
    assert abs(conductance.exact_conductance(two, "touching").first().phi - 1 / 4) < 1e-9
    assert abs(conductance.exact_conductance(two, "internal").first().phi - 1 / 3) < 1e-9
    assert abs(conductance.sweep_conductance(two, 24).first().phi - 1 / 7) < 1e-9
    low, high = conductance.conductance_bracket(141, "log_corrected", 0.1, 4 / 108)
    assert low <= 1 / 43 <= high


def test_bills_and_planner(spark):
    assert abs(cost.single_passes(200, 1.0) - 42.43) < 0.01 and abs(cost.use_count_space(2000, 200, 1.0, 10) - 28626) < 2
    assert abs(cost.use_probability_space(2000, 200, 1.0, 10) - 4141) < 2 and abs(cost.naive_batch_space(2000, 200, 1.0, 10) - 20141 - 2000) < 2001
    assert choose_method(10**10, 8, 1.0, 0.1) == "naive" and choose_method(10**10, 10**6, 1.0, 1e-9) == "use_count"
    assert explain_plan(spark, 2000, 200, 0.01, max_passes=10).where("method = 'single_walk' and fits").count() == 0
    assert regime("heavy_nodes", 1000, 100)["alpha"] == 0.1


def test_local_sampler_counts_edges_not_repeats(spark):
    """Five million slots on six edges; the sampler held a row for each and refused above four million."""
    often = [(0, 1, 2_000_000), (0, 2, 1_000_000), (1, 0, 1_000_000), (2, 0, 999_990), (2, 1, 7), (2, 2, 3)]
    net = prepare(EdgeStream(spark.createDataFrame(often, "src long, dst long, mult long")))
    ends = mixing_time.sample_at(net, 0, 1, 900, seed=3, sampler="local").groupBy("node").count().collect()
    assert {r["node"] for r in ends} == {1, 2} and abs(dict(ends)[1] - 600) < 80
    with pytest.raises(Exception, match="no node"):
        mixing_time.sample_at(net, 9, 1, 5, sampler="local").collect()
