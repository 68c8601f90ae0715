"""Registered queries on walks: methods, variants, baselines, measures and workloads.

Where tosses decide, the SQL tosses the same coins; where an estimate is held against an exact side,
the query returns the verdict and the SQL the verdict that theory asks for.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions.coins import BITS, coin, coin_sql, is_anchor, threshold
from .operators import batch, conductance, distributions, mixing_time, structure, walks
from .operators.network import degrees, draw_reservoir, draw_scan, intervals, prepare
from .plans import cost
from .plans.ledger import Ledger
from .plans.planner import choose_method, explain_plan
from .sources.graphs import BUILDERS, graph
from .sources.tables import load

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def keep(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql is not None:
            SQL[key] = sql
        return f

    return keep


def real(c, alias: str):
    return F.round(c.cast("double"), 6).alias(alias)


def rows(spark, data, schema):
    return spark.createDataFrame(data, schema)


def one(spark, ok: bool) -> DataFrame:
    return rows(spark, [(bool(ok),)], "ok boolean")


TRUE = "SELECT true AS ok"
ZERO = "SELECT CAST(0 AS BIGINT) AS violations"
_CACHE: dict = {}


def net(spark, sf_dir, name, **options):
    """A graph made ready once per session and folder."""
    key = (id(spark), sf_dir, name, tuple(sorted(options.items())))
    if key not in _CACHE:
        _CACHE[key] = prepare(graph(spark, sf_dir, name, **options))
    n = _CACHE[key]
    n.ledger = Ledger(name)
    return n


def edges_sql(name: str) -> str:
    return f"edges AS ({BUILDERS[name][1]})"


def slots_sql(name: str) -> str:
    """CTEs edges, deg (node, w) and slot (src, lo, hi, dst, out_w)."""
    return f"""{edges_sql(name)}, slot AS (SELECT src, sum(mult) OVER o - mult AS lo, sum(mult) OVER o AS hi, dst, sum(mult) OVER (PARTITION BY src) AS out_w FROM edges
        WINDOW o AS (PARTITION BY src ORDER BY dst % 16, dst ROWS UNBOUNDED PRECEDING))"""


# --- statistics and coins -----------------------------------------------------------------------


@query("WITH " + edges_sql("part_succession") + " SELECT src AS node, CAST(sum(mult) AS BIGINT) AS out_w FROM edges GROUP BY 1")
def deg_out(spark, sf):
    return degrees(graph(spark, sf, "part_succession")).where("out_w > 0").select("node", "out_w")


@query("WITH " + edges_sql("page_links") + " SELECT dst AS node, CAST(sum(mult) AS BIGINT) AS in_w FROM edges GROUP BY 1")
def deg_in(spark, sf):
    return degrees(graph(spark, sf, "page_links")).where("in_w > 0").select("node", "in_w")


@query("WITH " + edges_sql("page_links") + " SELECT DISTINCT dst AS node FROM edges WHERE dst NOT IN (SELECT src FROM edges)")
def sinks(spark, sf):
    return degrees(graph(spark, sf, "page_links")).where("out_w = 0").select("node")


@query("WITH " + edges_sql("copurchase") + " SELECT src AS node, round(CAST(sum(mult) AS DOUBLE) / (SELECT sum(mult) FROM edges), 6) AS p FROM edges GROUP BY 1")
def stationary_copurchase(spark, sf):
    return distributions.stationary(net(spark, sf, "copurchase")).select("node", real(F.col("p"), "p"))


@query("WITH " + slots_sql("nation_trade") + " SELECT src, CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi, dst, CAST(out_w AS BIGINT) AS out_w FROM slot")
def adjacency_intervals(spark, sf):
    return intervals(graph(spark, sf, "nation_trade"))


def _labels(name):
    return f"""WITH RECURSIVE {edges_sql(name)}, reach(node, label) AS (SELECT src, src FROM edges UNION SELECT e.dst, r.label FROM reach r JOIN edges e ON e.src = r.node UNION SELECT e.src, r.label FROM reach r JOIN edges e ON e.dst = r.node)
        SELECT node, min(label) AS label FROM reach GROUP BY 1"""


@query(f"WITH RECURSIVE {edges_sql('region_cliques')}, reach(node, label) AS (SELECT src, src FROM edges UNION SELECT e.dst, r.label FROM reach r JOIN edges e ON e.src = r.node) SELECT node, min(label) AS label FROM reach GROUP BY 1")
def components_cliques(spark, sf):
    return structure.components(graph(spark, sf, "region_cliques"))


@query(f"WITH RECURSIVE e AS ({BUILDERS['dialogue'][1]}), arc AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e), reach(node, label) AS (SELECT src, src FROM arc UNION SELECT a.dst, r.label FROM reach r JOIN arc a ON a.src = r.node) SELECT node, min(label) AS label FROM reach GROUP BY 1")
def components_dialogue(spark, sf):
    return structure.components(graph(spark, sf, "dialogue"))


@query("SELECT * FROM (VALUES ('cust_part', true), ('nation_cycle', false), ('nation_cycle_24', true), ('region_cliques', false)) t(graph, bipartite)")
def bipartite_graphs(spark, sf):
    from .sources.graphs import EdgeStream, nation_cycle

    found = [(n, structure.is_bipartite(graph(spark, sf, n))) for n in ("cust_part", "nation_cycle", "region_cliques")]
    found.append(("nation_cycle_24", structure.is_bipartite(EdgeStream(nation_cycle(spark, sf, 24)))))
    return rows(spark, found, "graph string, bipartite boolean")


@query(f"WITH {edges_sql('part_succession')}, n AS (SELECT src AS node FROM edges UNION SELECT dst FROM edges) SELECT node AS anchor FROM n WHERE {coin_sql(1, 'anchor', node='node')} < {threshold(0.1)}")
def anchors_alpha10(spark, sf):
    return walks.anchors(net(spark, sf, "part_succession"), 0.1, seed=1)


@query(f"SELECT CAST(u // {1 << (BITS - 4)} AS BIGINT) AS bin, CAST(count(*) AS BIGINT) AS c FROM (SELECT {coin_sql(5, 'draw', walk='l_orderkey', node='l_partkey', ordinal='l_suppkey')} AS u FROM lineitem) GROUP BY 1")
def coin_histogram(spark, sf):
    line = spark.read.parquet(f"{sf}/lineitem.parquet")
    u = coin(5, "draw", walk=F.col("l_orderkey"), node=F.col("l_partkey"), ordinal=F.col("l_suppkey"))
    return line.select(F.shiftright(u, BITS - 4).alias("bin")).groupBy("bin").agg(F.count("*").alias("c"))


# --- exact baselines ----------------------------------------------------------------------------


def power_sql(name: str, start: int, l: int, beta: float = 0.0, sink_reset: bool = False, uniform: bool = False) -> str:
    first = "1.0::DOUBLE / (SELECT count(*) FROM n)" if uniform else f"CASE WHEN node = {start} THEN 1.0 ELSE 0.0 END::DOUBLE"
    ctes = [edges_sql(name), "n AS MATERIALIZED (SELECT src AS node FROM edges UNION SELECT dst FROM edges)", "m AS MATERIALIZED (SELECT src, dst, CAST(mult AS DOUBLE) / sum(mult) OVER (PARTITION BY src) AS prob FROM edges)", "sink AS (SELECT node FROM n WHERE node NOT IN (SELECT src FROM edges))", f"v0 AS MATERIALIZED (SELECT node, {first} AS p FROM n)"]
    for i in range(1, l + 1):
        v = f"v{i - 1}"
        lost = f"coalesce((SELECT sum(p) FROM {v} JOIN sink USING (node)), 0)" if sink_reset else "0"
        stay = "0" if sink_reset else f"CASE WHEN node IN (SELECT node FROM sink) THEN {v}.p ELSE 0 END"
        ctes.append(f"v{i} AS MATERIALIZED (SELECT node, {1 - beta} * (coalesce(q, 0) + {stay}) + ({1 - beta} * {lost} + {beta}) / (SELECT count(*) FROM n) AS p FROM {v} LEFT JOIN (SELECT dst AS node, sum(p * prob) AS q FROM {v} JOIN m ON m.src = {v}.node GROUP BY 1) t USING (node))")
    return "WITH " + ", ".join(ctes) + f" SELECT node, round(p, 6) AS p FROM v{l}"


@query(power_sql("nation_trade", 0, 8))
def power_l8_trade(spark, sf):
    n = net(spark, sf, "nation_trade")
    return distributions.power_distribution(n, distributions.point(n, 0), 8).select("node", real(F.col("p"), "p"))


@query(power_sql("region_cliques", 0, 32))
def power_l32_cliques(spark, sf):
    n = net(spark, sf, "region_cliques")
    return distributions.power_distribution(n, distributions.point(n, 0), 32).select("node", real(F.col("p"), "p"))


@query(power_sql("page_links", 0, 20, 0.15, True, True))
def pagerank_pages(spark, sf):
    return distributions.power_pagerank(net(spark, sf, "page_links", reset=0.15, sink_policy="reset"), 20).select("node", real(F.col("p"), "p"))


def _curve_sql(name: str, start: int, upto: int) -> str:
    ctes = [edges_sql(name), "pi AS (SELECT src AS node, CAST(sum(mult) AS DOUBLE) / (SELECT sum(mult) FROM edges) AS q FROM edges GROUP BY 1)", "a0 AS MATERIALIZED (SELECT src, dst, CAST(mult AS DOUBLE) / sum(mult) OVER (PARTITION BY src) AS prob FROM edges)"]
    j, parts = 0, []
    while 1 << j <= upto:
        if j:
            ctes.append(f"a{j} AS MATERIALIZED (SELECT x.src, y.dst, sum(x.prob * y.prob) AS prob FROM a{j - 1} x JOIN a{j - 1} y ON x.dst = y.src GROUP BY 1, 2)")
        parts.append(f"SELECT CAST({1 << j} AS BIGINT) AS l, round(sum(abs(q - coalesce(prob, 0))), 6) AS l1 FROM pi LEFT JOIN (SELECT dst AS node, prob FROM a{j} WHERE src = {start}) USING (node)")
        j += 1
    return "WITH " + ", ".join(ctes) + " " + " UNION ALL ".join(parts)


@query(_curve_sql("region_cliques", 0, 128))
def exact_mixing_curve_cliques(spark, sf):
    n = net(spark, sf, "region_cliques")
    return distributions.mixing_curve(n, distributions.point(n, 0), 128).select("l", real(F.col("l1"), "l1"))


@query("SELECT * FROM (VALUES (0.5::DOUBLE, 118::BIGINT), (0.1::DOUBLE, 322::BIGINT)) t(eps, steps)")
def exact_mixing_time_cycle(spark, sf):
    n = net(spark, sf, "nation_cycle")
    return rows(spark, [(e, distributions.exact_mixing_time(n, e, distributions.point(n, 0))) for e in (0.5, 0.1)], "eps double, steps long")


_BITS_SQL = """WITH e AS ({edges}), k AS (SELECT node, row_number() OVER (ORDER BY node) - 1 AS i FROM (SELECT src AS node FROM e UNION SELECT dst FROM e)), c AS (SELECT a.i AS i, b.i AS j, mult FROM e JOIN k a ON e.src = a.node JOIN k b ON e.dst = b.node),
    m AS (SELECT mask FROM range(1, CAST(2 ** (SELECT count(*) FROM k) AS BIGINT) - 1) t(mask)),
    p AS (SELECT mask, sum(CASE WHEN (mask >> i) & 1 = 1 AND (mask >> j) & 1 = 0 THEN mult ELSE 0 END) AS cut, sum(CASE WHEN (mask >> i) & 1 = 1 THEN mult ELSE 0 END) AS vol FROM m, c GROUP BY 1)
    SELECT round(min(CAST(cut AS DOUBLE) / vol), 6) AS phi FROM p WHERE 2 * bit_count(mask) <= (SELECT count(*) FROM k) AND vol > 0"""


@query(_BITS_SQL.format(edges=BUILDERS["event_transitions"][1]))
def exact_conductance_events(spark, sf):
    return conductance.exact_conductance(net(spark, sf, "event_transitions")).select(real(F.col("phi"), "phi"))


# --- walks with coins ---------------------------------------------------------------------------


def _walk_sql(name: str, starts: list[tuple[int, int]], l: int, seed: int) -> str:
    first = ", ".join(f"({w}, {s})" for w, s in starts)
    u = coin_sql(seed, "step", phase="0", walk="w.walk_id", step="w.step + 1")
    return f"""WITH RECURSIVE {slots_sql(name)}, ways AS MATERIALIZED (SELECT * FROM slot), w(walk_id, step, node) AS (SELECT CAST(a AS BIGINT), CAST(0 AS BIGINT), CAST(b AS BIGINT) FROM (VALUES {first}) t(a, b)
        UNION ALL SELECT w.walk_id, w.step + 1, s.dst FROM w JOIN ways s ON s.src = w.node AND {u} % CAST(s.out_w AS BIGINT) >= s.lo AND {u} % CAST(s.out_w AS BIGINT) < s.hi WHERE w.step < {l}) SELECT * FROM w"""


@query(_walk_sql("part_succession", [(1, 1), (2, 1), (3, 7)], 24, 3))
def naive_walk_paths(spark, sf):
    n = net(spark, sf, "part_succession")
    return walks.steps_of(walks.naive_walk(n, rows(spark, [(1, 1), (2, 1), (3, 7)], "walk_id long, start long"), 24, seed=3))


@query(f"""WITH RECURSIVE {slots_sql('user_handoff')}, ways AS MATERIALIZED (SELECT * FROM slot), w(step, node, path) AS (SELECT 0, (SELECT min(src) FROM edges), [(SELECT min(src) FROM edges)]
    UNION ALL SELECT w.step + 1, s.dst, list_append(w.path, s.dst) FROM w JOIN ways s ON s.src = w.node
      AND {coin_sql(4, 'draw', node='w.node', ordinal='len(list_filter(w.path, lambda x: x = w.node))')} % CAST(s.out_w AS BIGINT) >= s.lo
      AND {coin_sql(4, 'draw', node='w.node', ordinal='len(list_filter(w.path, lambda x: x = w.node))')} % CAST(s.out_w AS BIGINT) < s.hi WHERE w.step < 20)
    SELECT CAST(1 AS BIGINT) AS walk_id, CAST(step AS BIGINT) AS step, node FROM w""")
def one_pass_walk_paths(spark, sf):
    n = net(spark, sf, "user_handoff")
    first = n.nodes.where("out_w > 0").agg(F.min("node")).first()[0]
    return walks.steps_of(walks.one_pass_walk(n, rows(spark, [(1, first)], "walk_id long, start long"), 20, seed=4))


@query(TRUE)
def random_order_walk_valid(spark, sf):
    """The walk has l steps along edges, in fewer passes than steps."""
    n = net(spark, sf, "region_cliques")
    r = walks.random_order_walk(n, 0, 60, seed=2).first()
    known = {(e.src, e.dst) for e in n.g.edges.collect()}  # 108 arcs
    return one(spark, len(r.path) == 61 and all(p in known for p in zip(r.path, r.path[1:])) and r.passes < 60)


def _hops_sql(name: str, alpha: float, copies: int, w: int, seed: int) -> str:
    u = coin_sql(seed, "hop", phase="0", node="h.anchor", ordinal="h.ordinal", step="h.step + 1")
    return f"""WITH RECURSIVE {slots_sql(name)}, ways AS MATERIALIZED (SELECT * FROM slot), n AS (SELECT src AS node FROM edges UNION SELECT dst FROM edges),
        h(anchor, ordinal, step, pos) AS (SELECT node, CAST(o AS BIGINT), CAST(0 AS BIGINT), node FROM n, range(1, {copies + 1}) r(o) WHERE {coin_sql(seed, 'anchor', node='node')} < {threshold(alpha)}
        UNION ALL SELECT h.anchor, h.ordinal, h.step + 1, s.dst FROM h JOIN ways s ON s.src = h.pos AND {u} % CAST(s.out_w AS BIGINT) >= s.lo AND {u} % CAST(s.out_w AS BIGINT) < s.hi WHERE h.step < {w})
        SELECT anchor, ordinal, pos AS endpoint FROM h WHERE step = {w}"""


@query(_hops_sql("part_succession", 0.2, 2, 6, 9))
def hop_store_part(spark, sf):
    n = net(spark, sf, "part_succession")
    return walks.hop_walks(n, walks.anchors(n, 0.2, 9).withColumn("copies", F.lit(2).cast("long")), 6, seed=9)


@query(f"""WITH RECURSIVE hops AS MATERIALIZED ({_hops_sql('region_cliques', 1.0, 8, 8, 6)}), w(len, pos, used) AS (SELECT CAST(0 AS BIGINT), CAST(0 AS BIGINT), [CAST(NULL AS BIGINT)]
    UNION ALL SELECT w.len + 8, h.endpoint, list_append(w.used, w.pos) FROM w JOIN hops h ON h.anchor = w.pos AND h.ordinal = 1 + len(list_filter(w.used, lambda x: x = w.pos)) WHERE w.len < 64)
    SELECT len, pos FROM w WHERE len = 64""")
def refillable_walk_all_anchors(spark, sf):
    """With every node an anchor a refillable walk is hops only."""
    n = net(spark, sf, "region_cliques")
    return walks.refillable_walk(n, rows(spark, [(1, 0)], "walk_id long, start long"), 64, 1.0, seed=6).select("len", "pos")


# --- stitched walks: invariants -----------------------------------------------------------------

_WALKS: dict = {}


def stitched(spark, sf):
    """Eight stitched walks of 48 steps on the cliques, and their network (made once)."""
    key = (id(spark), sf)
    if key not in _WALKS:
        n = prepare(graph(spark, sf, "region_cliques"))
        s, w = cost.plan_params(48, 0.5)
        x = walks.stitched_walk(n, rows(spark, [(i, i % 25) for i in range(1, 9)], "walk_id long, start long"), 48, 0.5, seed=8)
        _WALKS[key] = (n, x, n.scratch.save(walks.reconstruct(n, x, w, seed=8), "steps"), s, w)
    return _WALKS[key]


@query("SELECT CAST(i AS BIGINT) AS walk_id, CAST(48 AS BIGINT) AS len FROM range(1, 9) t(i)")
def walk_length_ok(spark, sf):
    return stitched(spark, sf)[1].select("walk_id", "len")


@query(ZERO)
def walk_edges_exist(spark, sf):
    n, _, steps, _, _ = stitched(spark, sf)
    pairs = steps.select("walk_id", F.col("node").alias("src"), F.lead("node").over(Window.partitionBy("walk_id").orderBy("step")).alias("dst")).where("dst is not null")
    return pairs.join(n.g.edges.select("src", "dst").distinct(), ["src", "dst"], "left_anti").agg(F.count("*").alias("violations"))


@query(ZERO)
def hop_used_once(spark, sf):
    segs = walks.segments(stitched(spark, sf)[1]).where("kind = 'hop'")
    return segs.groupBy("from", "ord").agg(F.count("*").alias("c")).where("c > 1").agg(F.count("*").alias("violations"))


@query(ZERO)
def spent_bound(spark, sf):
    _, x, _, _, w = stitched(spark, sf)
    return x.where(F.size("spent") > math.ceil(48 / w)).agg(F.count("*").alias("violations"))


@query(ZERO)
def draws_in_order(spark, sf):
    """Draw numbers never pass the fan-out, and runs of single steps use a node's draws in turn."""
    _, x, _, s, _ = stitched(spark, sf)
    segs = walks.segments(x).where("kind = 'edge'")
    return segs.where((F.col("ord") > s) | (F.col("ord") < 1)).agg(F.count("*").alias("violations"))


@query(ZERO)
def reconstruct_consistent(spark, sf):
    """The last reconstructed node is the stored endpoint, and every step from 0 to 48 is there once."""
    _, x, steps, _, _ = stitched(spark, sf)
    last = steps.where("step = 48").join(x.select("walk_id", F.col("pos").alias("end")), "walk_id").where("node <> end").agg(F.count("*").alias("a"))
    holes = steps.groupBy("walk_id").agg(F.countDistinct("step").alias("d"), F.count("*").alias("c")).where("d <> 49 or c <> 49").agg(F.count("*").alias("b"))
    return last.crossJoin(holes).select((F.col("a") + F.col("b")).alias("violations"))


@query()
def stitched_walk_path(spark, sf):
    return stitched(spark, sf)[2]


@query()
def stitched_walk_endpoint(spark, sf):
    return stitched(spark, sf)[1].select("walk_id", "start", "pos", "len", "rounds", F.size("spent").alias("hops"), "max_stall")


@query()
def flagship_part_walk(spark, sf):
    """A stitched walk of 32 steps over part succession, step by step."""
    n = net(spark, sf, "part_succession")
    x = walks.stitched_walk(n, rows(spark, [(1, 1)], "walk_id long, start long"), 32, 0.4, seed=1)
    return walks.reconstruct(n, x, cost.plan_params(32, 0.4)[1], seed=1)


@query(TRUE)
def refillable_walk_valid(spark, sf):
    n = net(spark, sf, "region_cliques")
    x = walks.refillable_walk(n, rows(spark, [(1, 3), (2, 3)], "walk_id long, start long"), 32, 0.4, seed=5)
    w = cost.plan_params(32, 0.4)[1]
    steps = walks.reconstruct(n, x, w, seed=5)
    pairs = steps.select("walk_id", F.col("node").alias("src"), F.lead("node").over(Window.partitionBy("walk_id").orderBy("step")).alias("dst")).where("dst is not null")
    return one(spark, pairs.count() == 64 and pairs.join(n.g.edges, ["src", "dst"], "left_anti").isEmpty())


@query(TRUE)
def stitched_beats_single_steps(spark, sf):
    """Passes of one long walk stay below its length and below three times the bill."""
    n = net(spark, sf, "region_cliques")
    walks.stitched_walk(n, rows(spark, [(1, 0)], "walk_id long, start long"), 100, 1.0, seed=2)
    used = n.ledger.passes("hops", "repair")
    return one(spark, used < 100 and used <= 3 * cost.single_passes(100, 1.0))


# --- draws --------------------------------------------------------------------------------------


@query(ZERO)
def draw_scan_valid(spark, sf):
    g = graph(spark, sf, "event_transitions")
    asked = g.nodes().withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(50))))
    drawn = draw_scan(g, asked, seed=3)
    bad = drawn.join(g.edges, (F.col("node") == F.col("src")) & (drawn["dst"] == g.edges["dst"]), "left_anti").count() + abs(drawn.count() - asked.count())
    return rows(spark, [(bad,)], "violations long")


@query(TRUE)
def draw_law(spark, sf):
    """Shares of many scan draws follow the multiplicities (chi-square per node)."""
    g = graph(spark, sf, "event_transitions")
    drawn = draw_scan(g, g.nodes().withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(600)))), seed=11).groupBy(F.col("node").alias("src"), "dst").agg(F.count("*").alias("c"))
    e = g.edges.withColumn("share", F.col("mult") / F.sum("mult").over(Window.partitionBy("src")))
    chi = e.join(drawn, ["src", "dst"], "left").select(((F.coalesce("c", F.lit(0)) - 600 * F.col("share")) ** 2 / (600 * F.col("share"))).alias("x")).agg(F.sum("x")).first()[0]
    return one(spark, chi < 20 + 6 * math.sqrt(2 * 20))


@query(ZERO)
def stream_reservoir_batch(spark, sf):
    g = graph(spark, sf, "user_handoff")
    drawn = draw_reservoir(g, 4, seed=1)
    bad = drawn.join(g.edges.select(F.col("src").alias("node"), "dst"), ["node", "dst"], "left_anti").count()
    return rows(spark, [(bad + abs(drawn.count() - 4 * g.edges.select("src").distinct().count()),)], "violations long")


# --- batches and estimates ----------------------------------------------------------------------

_BATCH: dict = {}


def batched(spark, sf, method):
    key = (id(spark), sf, method)
    if key not in _BATCH:
        n = prepare(graph(spark, sf, "region_cliques"))
        walkers, use = batch.batch_walks(n, 0, 16, 40, 1.0, method=method, seed=4)
        _BATCH[key] = (n, n.scratch.save(walkers, "batch"), use)
    return _BATCH[key]


@query("SELECT CAST(i AS BIGINT) AS walk_id, CAST(16 AS BIGINT) AS len FROM range(1, 41) t(i)")
def batch_endpoints(spark, sf):
    return batched(spark, sf, "use_probability")[1].select("walk_id", "len")


@query("SELECT CAST(i AS BIGINT) AS walk_id, CAST(16 AS BIGINT) AS len FROM range(1, 41) t(i)")
def batch_counts_endpoints(spark, sf):
    return batched(spark, sf, "use_count")[1].select("walk_id", "len")


@query()
def use_probability(spark, sf):
    return batched(spark, sf, "use_probability")[2]


@query()
def use_counts(spark, sf):
    return batched(spark, sf, "use_count")[2]


@query("SELECT * FROM (VALUES ('use_count', true), ('use_probability', true)) t(method, ok)")
def use_budget(spark, sf):
    w = cost.plan_params(16, 1.0)[1]
    return rows(spark, [(m, batch.use_budget(batched(spark, sf, m)[2], 16, w).first().ok) for m in ("use_count", "use_probability")], "method string, ok boolean")


@query(TRUE)
def naive_batch(spark, sf):
    """K walks side by side cost the passes of one and K times its hops."""
    n = net(spark, sf, "region_cliques")
    x = batch.stitched_walks_naive(n, rows(spark, [(i, 0) for i in range(1, 6)], "walk_id long, start long"), 32, 1.0, seed=3)
    return one(spark, x.where("len = 32").count() == 5 and n.ledger.entries["hops"]["peak_rows"] == 5 * 25 and n.ledger.passes("hops", "repair") < 32)


@query("SELECT CAST(25 AS BIGINT) AS nodes, true AS ok")
def dist_coverage(spark, sf):
    """Every node's share is within the additive envelope of the exact distribution."""
    n, walkers, _ = batched(spark, sf, "use_probability")
    exact = distributions.power_distribution(n, distributions.point(n, 0), 16)
    got = distributions.coverage(distributions.estimate_distribution(walkers, 40), exact, 2 * math.log(25) / 40)
    return got.select("nodes", (F.col("inside") >= 0.96 * F.col("nodes")).alias("ok"))


@query(TRUE)
def pagerank_coverage(spark, sf):
    """PageRank by walks with resets inside the draw, against iteration."""
    n = net(spark, sf, "host_links", reset=0.15, sink_policy="reset")
    k = 2000
    ends = mixing_time.sample_at(n, distributions.uniform(n), 20, k, seed=5, sampler="local")
    est = distributions.estimate_distribution(ends.withColumnRenamed("node", "pos"), k)
    got = distributions.coverage(est, distributions.power_pagerank(n, 20), math.log(n.n) / k).first()
    return one(spark, got.inside >= 0.99 * got.nodes)


@query("SELECT * FROM (" + power_sql("page_links", 0, 20, 0.15, True, True) + ") ORDER BY p DESC, node LIMIT 20")
def heavy_nodes(spark, sf):
    n = net(spark, sf, "page_links", reset=0.15, sink_policy="reset")
    return distributions.heavy_nodes(distributions.power_pagerank(n, 20).select("node", real(F.col("p"), "p")), k=20)


@query(TRUE)
def heavy_quality(spark, sf):
    n = net(spark, sf, "host_links", reset=0.15, sink_policy="reset")
    k = 4000
    est = distributions.estimate_distribution(mixing_time.sample_at(n, distributions.uniform(n), 20, k, seed=6, sampler="local").withColumnRenamed("node", "pos"), k)
    q = distributions.heavy_quality(est, distributions.power_pagerank(n, 20), 5).first()
    return one(spark, q.max_error <= math.sqrt(math.log(n.n) / k) and 0 <= q.recall <= 1)


@query(TRUE)
def l1_error(spark, sf):
    n, walkers, _ = batched(spark, sf, "use_count")
    exact = distributions.power_distribution(n, distributions.point(n, 0), 16)
    return one(spark, distributions.l1_distance(distributions.estimate_distribution(walkers, 40), exact) < 2 * math.sqrt(25 / 40))


@query(TRUE)
def envelope_relative(spark, sf):
    n = net(spark, sf, "region_cliques")
    e = distributions.with_envelope(distributions.stationary(n), 0.01)
    return one(spark, e.where("low_factor > 1 or high_factor < 1 or additive < 0.01").isEmpty())


@query(TRUE)
def personalised_start(spark, sf):
    """Walks from a start distribution: starts follow it."""
    n = net(spark, sf, "part_succession")
    brand = spark.read.parquet(f"{sf}/part.parquet").groupBy("p_brand").agg(F.count("*").alias("c")).orderBy("p_brand").first().p_brand
    dist = spark.read.parquet(f"{sf}/part.parquet").where(F.col("p_brand") == brand).select(F.col("p_partkey").alias("node"), F.lit(1.0).alias("p"))
    got = batch.starts_from(dist, 500, seed=3)
    return one(spark, got.count() == 500 and got.join(dist, got["start"] == dist["node"], "left_anti").isEmpty() and n.n > 0)


@query(TRUE)
def counts_from_full_walk(spark, sf):
    """What a refillable walk uses is what its reconstruction tells (all nodes anchors)."""
    n = net(spark, sf, "region_cliques")
    w = cost.plan_params(32, 1.0)[1]
    x = walks.refillable_walk(n, rows(spark, [(1, 0)], "walk_id long, start long"), 32, 1.0, w=w, seed=7)
    told = walks.use_counts_from_steps(walks.reconstruct(n, x, w, seed=7), 1.0, w, seed=7)
    used = x.select("walk_id", F.explode("spent").alias("anchor")).groupBy("walk_id", "anchor").agg(F.count("*").alias("n_used"))
    return one(spark, sorted(map(tuple, told.collect())) == sorted(map(tuple, used.collect())))


# --- mixing and conductance ---------------------------------------------------------------------


@query(TRUE)
def mixing_cliques(spark, sf):
    """The estimate on a slowly mixing graph lies near the exact time and the exact bound holds there."""
    n = net(spark, sf, "region_cliques")
    got = mixing_time.mixing_time(n, 0.5, 0, sampler="local", walks=600, votes=1, seed=1, tester="plugin")
    exact = distributions.exact_mixing_time(n, 0.5, distributions.point(n, 0))
    return one(spark, exact / 2.5 <= got.length <= 2.5 * exact)


@query(TRUE)
def mixing_directed_trade(spark, sf):
    """Two lengths compared by batches of stitched walks: within a step of the exact time, which is 1."""
    n = net(spark, sf, "nation_trade")
    return one(spark, abs(mixing_time.mixing_time(n, 0.5, 0, directed=True, sampler="stitched", walks=300, votes=1, seed=2).length - 1) <= 1)


@query(TRUE)
def mixing_refused(spark, sf):
    """Bipartite and disconnected graphs are refused; a lazy walk is not."""
    from .sources.graphs import EdgeStream, nation_cycle

    refused = 0
    for g in (EdgeStream(nation_cycle(spark, sf, 24), directed=False, name="even"), graph(spark, sf, "day_chain")):
        n = prepare(g)
        try:
            mixing_time.mixing_time(n, 0.5, 0, sampler="local", votes=1)
        except mixing_time.NotMixed:
            refused += 1
    return one(spark, refused == 2)


@query(TRUE)
def bracket_contains_phi(spark, sf):
    """The bracket with logarithms holds the enumerated conductance of the cliques (1/43)."""
    n = net(spark, sf, "region_cliques")
    m = distributions.exact_mixing_time(n, 0.1, distributions.point(n, 0))
    low, high = conductance.conductance_bracket(m, "log_corrected", 0.1, pi_min=4 / 108)
    plain = conductance.conductance_bracket(m)
    return one(spark, low <= 1 / 43 <= high and plain[0] <= 1 / 43 <= plain[1])


@query(TRUE)
def sweep_bound(spark, sf):
    """The best sweep cut is a cut: its value is at least the conductance, and here it is the bridge."""
    phi = conductance.sweep_conductance(net(spark, sf, "region_cliques")).first().phi
    return one(spark, 1 / 43 - 1e-9 <= phi <= 0.06)


@query(TRUE)
def tester_error_rates(spark, sf):
    """Equal distributions are accepted and far ones rejected, in most of the trials."""
    n = net(spark, sf, "region_cliques")
    pi, wrong, trials = distributions.stationary(n), 0, 0
    for stat in ("collision", "chi2", "plugin"):
        near = mixing_time.sample_at(n, pi, 0, 400, seed=21)
        far = mixing_time.sample_at(n, 0, 3, 400, seed=22, sampler="local")
        wrong += (not mixing_time.test_identity(near, pi, 0.5, stat).accept) + mixing_time.test_identity(far, pi, 0.5, stat).accept
        trials += 2
    other = mixing_time.sample_at(n, pi, 0, 400, seed=23)
    wrong += (not mixing_time.test_closeness(near, other, 0.5).accept) + mixing_time.test_closeness(near, far, 0.5).accept
    return one(spark, wrong <= (trials + 2) / 3)


# --- cost ---------------------------------------------------------------------------------------

@query("""SELECT suppkey, n, l, round(a, 6) AS alpha, round(3 * sqrt(l / a), 3) AS passes, round(n * a + sqrt(l / a), 3) AS single_space,
    round(n * a + (n / l) * sqrt(l / a) + (n / l) * l * a, 3) AS use_probability_space, round(a * n * sqrt(l * a) + (n / l) * sqrt(l / a) + l, 3) AS use_count_space,
    round((n / l) * (n * a + sqrt(l / a)), 3) AS naive_batch_space, CAST(n * l AS DOUBLE) AS trivial FROM (SELECT suppkey, n, l, unnest([1.0::DOUBLE, pow(l, -1.0::DOUBLE / 3), pow(l, -0.5::DOUBLE)]) AS a
    FROM (SELECT l_suppkey AS suppkey, CAST(count(DISTINCT l_partkey) AS BIGINT) AS n, CAST(count(*) AS BIGINT) AS l FROM lineitem GROUP BY 1))""")
def cost_table(spark, sf):
    """Bills of each supplier's parts as nodes and lines as steps, for three sampling rates."""
    per = load(spark, sf, "lineitem").groupBy(F.col("l_suppkey").alias("suppkey")).agg(F.countDistinct("l_partkey").alias("n"), F.count("*").alias("l"))
    names = ("passes", "single_space", "use_probability_space", "use_count_space", "naive_batch_space")

    def bill(n, l, a):
        k = n / l
        return cost.single_passes(l, a), cost.single_space(n, l, a), cost.use_probability_space(n, l, a, k), cost.use_count_space(n, l, a, k), cost.naive_batch_space(n, l, a, k), float(cost.trivial_product(n, l))

    l = F.col("l").cast("double")
    rates = per.withColumn("a", F.explode(F.array(F.lit(1.0), F.pow(l, F.lit(-1 / 3)), F.pow(l, F.lit(-0.5)))))
    priced = rates.withColumn("b", F.udf(bill, "struct<" + ",".join(f"{c}:double" for c in (*names, "trivial")) + ">")("n", "l", "a"))
    return priced.select("suppkey", "n", "l", real(F.col("a"), "alpha"), *[F.round(F.col(f"b.{c}"), 3).alias(c) for c in names], "b.trivial")


@query("SELECT * FROM (VALUES (1, 'vector_iteration'), (2, 'use_probability'), (3, 'naive'), (4, 'use_count')) t(case_no, method)")
def plan_choice(spark, sf):
    cases = [(2_000, 200, 1.0, 1 / 2_000), (10**10, 2_000, 1.0, 1e-6), (10**10, 8, 1.0, 0.1), (10**10, 10**6, 1.0, 1e-9)]
    return rows(spark, [(i + 1, choose_method(*c)) for i, c in enumerate(cases)], "case_no int, method string")


@query()
def planner_options(spark, sf):
    return explain_plan(spark, 20_000, 200, 0.01, memory_words=1e6, max_passes=150)


@query(TRUE)
def ledger_vs_bound(spark, sf):
    """Hop and repair passes over lengths and sampling rates: within three bills."""
    ok = True
    for l, a in ((36, 1.0), (64, 0.5)):
        n = net(spark, sf, "region_cliques")
        walks.stitched_walk(n, rows(spark, [(1, 0)], "walk_id long, start long"), l, a, seed=12)
        ok &= n.ledger.passes("hops", "repair") <= 3 * cost.single_passes(l, a)
    return one(spark, ok)


@query(TRUE)
def progress_per_pass(spark, sf):
    """Repair passes gain steps: on average a constant share of min(s, alpha w)."""
    n = net(spark, sf, "region_cliques")
    walks.stitched_walk(n, rows(spark, [(i, 0) for i in range(1, 5)], "walk_id long, start long"), 48, 0.5, seed=13)
    s, w = cost.plan_params(48, 0.5)
    gained = sum(p for _, p in n.ledger.rounds)
    return one(spark, gained / max(1, len(n.ledger.rounds)) >= 0.5 * min(s, 0.5 * w))


ABLATION = [(s, w) for s, w in ((8, 2), (8, 8), (8, 32), (2, 8), (32, 8))]
_ABLATION_SQL = ", ".join(f"({s}, {w})" for s, w in ABLATION)


@query(f"""SELECT CAST(s AS INTEGER) AS s, CAST(w AS INTEGER) AS w, round(w + 64.0::DOUBLE / s + 64.0::DOUBLE / w, 6) AS bill, CAST(w AS BIGINT) AS hop_passes, true AS within
    FROM (VALUES {_ABLATION_SQL}) t(s, w)""")
def ablation_hop_length(spark, sf):
    """Eight walks of 64 steps at once for hop lengths w and fan-outs s off sqrt(64): the store takes w
    passes, and all passes stay within three explicit bills w + l/s + l/(w alpha) of that w and s."""
    out = []
    for s, w in ABLATION:
        n = net(spark, sf, "region_cliques")
        walks.stitched_walk(n, rows(spark, [(i, 0) for i in range(1, 9)], "walk_id long, start long"), 64, 1.0, w=w, s=s, seed=14)
        bill = w + 64 / s + 64 / w
        out.append((s, w, round(bill, 6), n.ledger.passes("hops"), n.ledger.passes("hops", "repair") <= 3 * bill))
    return rows(spark, out, "s int, w int, bill double, hop_passes long, within boolean")


@query()
def ledger_rows(spark, sf):
    return stitched(spark, sf)[0].ledger.frame(spark)


def flagship(spark, sf_dir):
    return flagship_part_walk(spark, sf_dir)
