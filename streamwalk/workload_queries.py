"""The claims' workloads as small measured tables; SQL where the result is exact."""

from __future__ import annotations

import math

from pyspark.sql import functions as F

from .operators import batch, distributions, mixing_time, walks
from .operators.network import prepare
from .plans import cost
from .plans.planner import regime
from .sources.graphs import graph
from .sources.tables import load
from .walk_queries import edges_sql, net, real, rows

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return keep


WALK = "walk_id long, start long"
BILL = "l long, alpha double, s int, w int, hop_passes long, repair_passes long, bill double, words long, spent int, stall int"


def _measured(spark, sf, name, l, alpha, start=0, seed=1, w=None, refill=False):
    """One walk's ledger beside its bill."""
    n = net(spark, sf, name)
    x = walks.run_walks(n, rows(spark, [(1, start)], WALK), l, alpha, w=w, seed=seed, refill=refill).select(F.size("spent").alias("k"), "max_stall").first()
    s, used = cost.plan_params(l, alpha, None, w, force=True)
    return (l, float(alpha), s, used, n.ledger.passes("hops"), n.ledger.passes("repair"), cost.single_passes(l, alpha), n.ledger.words(), x.k, x.max_stall)


@query()
def w1_sampling_rates(spark, sf):
    """One walk over part succession for falling sampling rates: fewer words, more passes."""
    return rows(spark, [_measured(spark, sf, "part_succession", 64, a, start=1) for a in (1.0, 64 ** (-1 / 3), 9 / 64)], BILL)


@query()
def w2_all_anchors(spark, sf):
    """All nodes anchors: passes grow as the root of the length."""
    return rows(spark, [_measured(spark, sf, "region_cliques", l, 1.0) for l in (16, 64, 144)], BILL)


@query()
def w3_length_of_n(spark, sf):
    """A walk as long as the graph has nodes, sampled at n**(-1/3)."""
    n = net(spark, sf, "region_cliques").n
    return rows(spark, [_measured(spark, sf, "region_cliques", n, regime("cuberoot_n", n, n)["alpha"])], BILL)


@query()
def w4_baselines(spark, sf):
    """Passes and words of the simple methods and the stitched walk for one length."""
    l, n, out = 36, net(spark, sf, "region_cliques"), []
    start = rows(spark, [(1, 0)], WALK)
    walks.naive_walk(n, start, l).count()
    out.append(("naive", n.ledger.passes("step"), l))
    n = net(spark, sf, "region_cliques")
    walks.one_pass_walk(n, start, l).count()
    out.append(("one_pass", n.ledger.passes("step"), n.n * l))
    r = walks.random_order_walk(n, 0, l, seed=1).first()
    out.append(("random_order", r.passes, 1))
    m = _measured(spark, sf, "region_cliques", l, 1.0)
    out.append(("stitched", m[4] + m[5], m[7]))
    return rows(spark, out, "method string, passes long, words long")


@query()
def w5_n_over_l(spark, sf):
    """n / l walks at once: hops stored by the batch beside K copies of every anchor's hop."""
    n = prepare(graph(spark, sf, "region_cliques"))
    l, k = 9, max(2, n.n // 9)
    batch.batch_walks(n, 0, l, k, 1.0, seed=3)
    return rows(spark, [(n.n, l, k, n.ledger.passes(), n.ledger.entries["hops"]["peak_rows"], cost.use_probability_space(n.n, l, 1.0, k), cost.naive_batch_space(n.n, l, 1.0, k))], "n long, l long, k long, passes long, hops long, batch_bill double, naive_bill double")


@query("SELECT * FROM (VALUES (0.1::DOUBLE, true), (0.03::DOUBLE, true)) t(eps, inside)")
def w6_error_envelopes(spark, sf):
    """Walk distributions for falling eps: every node within sqrt(eps p) + eps, twice for luck."""
    n = net(spark, sf, "event_transitions")
    exact = n.scratch.save(distributions.power_distribution(n, distributions.uniform(n), 8), "exact", few=True)
    out = []
    for eps in (0.1, 0.03):
        k = cost.walks_needed(n.n, eps)
        ends = mixing_time.sample_at(n, distributions.uniform(n), 8, k, seed=2, sampler="naive").withColumnRenamed("node", "pos")
        got = distributions.coverage(distributions.estimate_distribution(ends, k), exact, 4 * eps).first()
        out.append((eps, got.inside == got.nodes))
    return rows(spark, out, "eps double, inside boolean")


@query()
def w8_heavy_regime(spark, sf):
    """PageRank walks with eps = M/n and alpha = M**-0.5: the heaviest nodes of the host graph."""
    n = net(spark, sf, "host_links", reset=0.15, sink_policy="reset")
    return distributions.heavy_nodes(distributions.pagerank_walks(n, 0.1, m_time=9, seed=4, regime="heavy_nodes"), k=5)


@query()
def w9_use_counts_against_shares(spark, sf):
    """Hops stored by the two batch methods for as many walks as eps = 1/n asks for."""
    out = []
    for method in ("use_probability", "use_count"):
        n = prepare(graph(spark, sf, "event_transitions"))
        k = cost.walks_needed(n.n, regime("all_nodes", n.n, 16)["eps"])
        batch.batch_walks(n, 0, 16, k, 1.0, method=method, seed=5)
        out.append((method, k, n.ledger.passes(), n.ledger.entries["hops"]["peak_rows"], n.ledger.shortages))
    return rows(spark, out, "method string, k long, passes long, hops long, shortages long")


@query("SELECT true AS ok")
def w10_every_node(spark, sf):
    """eps = 1/n: the envelope sqrt(p/n) + 1/n holds at every node (with the constant 4)."""
    n = net(spark, sf, "nation_trade")
    k = cost.walks_needed(n.n, 1 / n.n)
    exact = distributions.power_distribution(n, distributions.point(n, 0), 4)
    ends = mixing_time.sample_at(n, 0, 4, k, seed=6, sampler="naive").withColumnRenamed("node", "pos")
    got = distributions.coverage(distributions.estimate_distribution(ends, k), exact, 4 / n.n).first()
    return rows(spark, [(got.inside == got.nodes,)], "ok boolean")


@query("SELECT * FROM (VALUES ('few_passes', 1.0::DOUBLE, 36.0::DOUBLE), ('small_space', 0.006944::DOUBLE, 432.0::DOUBLE)) t(preset, alpha, passes)")
def w13_presets(spark, sf):
    """Pass bills of the two mixing presets at M = 144."""
    return rows(spark, [(p, round(regime(p, 25, 144)["alpha"], 6), round(cost.single_passes(144, regime(p, 25, 144)["alpha"]), 6)) for p in ("few_passes", "small_space")], "preset string, alpha double, passes double")


@query("WITH " + edges_sql("copurchase") + " SELECT CAST(count(DISTINCT src) AS BIGINT) AS n, CAST(count(*) AS BIGINT) AS arcs, round(count(DISTINCT src) / sqrt(count(*)), 6) AS share FROM edges")
def w16_dense(spark, sf):
    """On a dense graph n words are few beside the edges: n / sqrt(arcs)."""
    e = graph(spark, sf, "copurchase").edges
    return e.agg(F.countDistinct("src").alias("n"), F.count("*").alias("arcs")).select("n", "arcs", real(F.col("n") / F.sqrt("arcs"), "share"))


@query()
def w17_hop_lengths(spark, sf):
    """Passes for hop lengths around the root of l / alpha."""
    return rows(spark, [_measured(spark, sf, "region_cliques", 64, 1.0, w=w, seed=14) for w in (2, 8, 32)], BILL)


@query()
def w18_reuse_of_anchors(spark, sf):
    """The walk that may use an anchor again beside the one that may not."""
    out = [(str(r), *_measured(spark, sf, "region_cliques", 64, 1.0, refill=r, seed=15)[4:6]) for r in (False, True)]
    return rows(spark, out, "refill string, hop_passes long, repair_passes long")


@query()
def w19_brand_start(spark, sf):
    """Distribution after 8 steps from the parts of one brand, estimated, ten heaviest."""
    n = net(spark, sf, "part_succession")
    part = load(spark, sf, "part")
    brand = part.agg(F.min("p_brand")).first()[0]
    dist = part.where(F.col("p_brand") == brand).select(F.col("p_partkey").alias("node"), F.lit(1.0).alias("p"))
    k = 500
    ends = walks.naive_walk(n, batch.starts_from(dist, k, seed=7), 8, seed=7).select(F.element_at("path", -1).alias("pos"))
    return distributions.heavy_nodes(distributions.estimate_distribution(ends, k), k=10)


@query("WITH " + edges_sql("doc_term") + " SELECT src AS node, round(sum(mult) / (SELECT sum(mult) FROM edges)::DOUBLE, 6) AS p FROM edges GROUP BY 1 ORDER BY sum(mult) DESC, node LIMIT 10")
def w20_top_terms(spark, sf):
    """Heaviest nodes of the document-term graph's stationary distribution."""
    e = graph(spark, sf, "doc_term").edges.groupBy(F.col("src").alias("node")).agg(F.sum("mult").alias("d"))
    total = e.agg(F.sum("d")).first()[0]
    return e.orderBy(F.desc("d"), "node").limit(10).select("node", real(F.col("d") / F.lit(float(total)), "p"))


@query("""SELECT CAST(epoch(time_bucket(INTERVAL 1 DAY, ts)) AS BIGINT) AS day, event_type AS src, next AS dst, CAST(count(*) AS BIGINT) AS mult
    FROM (SELECT ts, event_type, lead(event_type) OVER (PARTITION BY user_id, time_bucket(INTERVAL 1 DAY, ts) ORDER BY ts, event_id) AS next FROM events) WHERE next IS NOT NULL GROUP BY 1, 2, 3""")
def w21_daily_transitions(spark, sf):
    """Transition edges of each day's window."""
    from pyspark.sql import Window

    e = load(spark, sf, "events").withColumn("day", F.unix_timestamp(F.date_trunc("day", F.col("ts").cast("timestamp"))))
    step = F.lead("event_type").over(Window.partitionBy("user_id", "day").orderBy("ts", "event_id"))
    return e.select("day", F.col("event_type").alias("src"), step.alias("dst")).where("dst is not null").groupBy("day", "src", "dst").agg(F.count("*").alias("mult"))


@query("SELECT * FROM (VALUES ('identity', 2000::BIGINT, 0.5::DOUBLE, CAST(ceil(sqrt(2000) * 4 * ln(2000)) AS BIGINT)), ('closeness', 2000::BIGINT, 0.5::DOUBLE, CAST(ceil(pow(2000, 2.0/3) * pow(0.5, -4.0/3) * ln(2000)) AS BIGINT))) t(kind, n, eps, samples)")
def samples_needed(spark, sf):
    return rows(spark, [(k, 2000, 0.5, cost.samples_needed(2000, 0.5, k)) for k in ("identity", "closeness")], "kind string, n long, eps double, samples long")


@query("SELECT CAST(n AS BIGINT) AS n, CAST(ceil(ln(n) / 0.01) AS BIGINT) AS walks FROM (VALUES (25), (2000), (20000)) t(n)")
def walks_needed(spark, sf):
    return rows(spark, [(n, cost.walks_needed(n, 0.01)) for n in (25, 2000, 20000)], "n long, walks long")


@query("""SELECT CAST(m AS BIGINT) AS m, CAST(count(*) AS BIGINT) AS customers, round(1 / (2.0::DOUBLE * m), 6) AS low, round(sqrt(2.0::DOUBLE / m), 6) AS high
    FROM (SELECT o_custkey, count(*) AS m FROM orders WHERE o_custkey IS NOT NULL GROUP BY 1) GROUP BY m""")
def conductance_bracket(spark, sf):
    """Brackets for mixing times as long as customers' numbers of orders."""
    from .operators.conductance import conductance_bracket as bracket

    per = load(spark, sf, "orders").where("o_custkey is not null").groupBy("o_custkey").agg(F.count("*").alias("m"))
    both = F.udf(lambda m: bracket(m), "struct<low:double,high:double>")
    times = per.groupBy("m").agg(F.count("*").alias("customers")).withColumn("b", both("m"))
    return times.select("m", "customers", real(F.col("b.low"), "low"), real(F.col("b.high"), "high"))


@query("SELECT CAST(j AS BIGINT) AS j, round(sqrt(0.25 / 2 ** j) + 1 / 2 ** j, 6) AS p_bound, round(sqrt(0.5 / 2 ** j * 12) + 12 / 2 ** j, 6) AS q_bound FROM range(0, 8) t(j)")
def use_bounds(spark, sf):
    return rows(spark, [(j, round(cost.use_probability_bound(0.25, j), 6), round(cost.use_count_bound(0.5, j, 144, 12), 6)) for j in range(8)], "j long, p_bound double, q_bound double")


@query("SELECT CAST(l AS BIGINT) AS l, round(a, 6) AS alpha, CAST(greatest(1, ceil(sqrt(l * a) - 1e-9)) AS INTEGER) AS s, CAST(least(l, greatest(1, ceil(sqrt(l / a) - 1e-9))) AS INTEGER) AS w FROM (VALUES (200, 1.0::DOUBLE), (200, 0.25::DOUBLE), (64, 0.5::DOUBLE), (9, 1.0::DOUBLE)) t(l, a)")
def plan_params(spark, sf):
    return rows(spark, [(l, a, *cost.plan_params(l, a)) for l, a in ((200, 1.0), (200, 0.25), (64, 0.5), (9, 1.0))], "l long, alpha double, s int, w int")


@query("SELECT true AS ok")
def walk_independence(spark, sf):
    """Endpoints of many walks meet as often as independent ones would: pairs near the sum of squares."""
    n = net(spark, sf, "nation_trade")
    k = 600
    ends = mixing_time.sample_at(n, 0, 6, k, seed=8, sampler="local")
    exact = distributions.power_distribution(n, distributions.point(n, 0), 6).agg(F.sum(F.col("p") * F.col("p"))).first()[0]
    pairs = ends.groupBy("node").count().agg(F.sum(F.expr("count * (count - 1) / 2"))).first()[0]
    expected = exact * k * (k - 1) / 2
    return rows(spark, [(abs(pairs - expected) <= 6 * math.sqrt(expected) + 0.1 * expected,)], "ok boolean")
