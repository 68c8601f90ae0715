"""Relational operators that users of the walks need, each as a query over the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from .functions.coins import coin, coin_sql, is_anchor, register, threshold
from .sources.graphs import BUILDERS, graph
from .sources.tables import event_values, load, page_links, read_edges, write_bucketed, write_edges
from .walk_queries import edges_sql, real

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return keep


def n64(c, alias):
    return c.cast("long").alias(alias)


TRADE = "WITH " + edges_sql("nation_trade") + " "
PARTS = "WITH " + edges_sql("part_succession") + " "
PART_ANCHOR = coin_sql(1, "anchor", node="src") + f" < {threshold(0.1)}"


# --- projections and predicates -----------------------------------------------------------------


@query(PARTS + "SELECT least(src, dst) AS low, greatest(src, dst) AS high, mult FROM edges")
def op_project_edges(spark, sf):
    return graph(spark, sf, "part_succession").edges.select(F.least("src", "dst").alias("low"), F.greatest("src", "dst").alias("high"), "mult")


@query("SELECT l_orderkey, l_partkey, l_suppkey FROM lineitem WHERE l_partkey <> l_suppkey AND l_suppkey IN (1, 2, 3) AND l_quantity BETWEEN 10 AND 20")
def op_filter_pred(spark, sf):
    return load(spark, sf, "lineitem").where((F.col("l_partkey") != F.col("l_suppkey")) & F.col("l_suppkey").isin(1, 2, 3) & F.col("l_quantity").between(10, 20)).select("l_orderkey", "l_partkey", "l_suppkey")


@query(f"SELECT p_partkey FROM part WHERE {coin_sql(1, 'anchor', node='p_partkey')} < {threshold(0.1)}")
def op_filter_hash(spark, sf):
    return load(spark, sf, "part").where(is_anchor(F.col("p_partkey"), 0.1, 1)).select("p_partkey")


@query("SELECT page_id FROM pages WHERE url LIKE '%.example.%' AND regexp_matches(url, '^https?://[a-z.]*') AND starts_with(url, 'http')")
def op_filter_like(spark, sf):
    return load(spark, sf, "pages").where(F.col("url").like("%.example.%") & F.col("url").rlike("^https?://[a-z.]*") & F.col("url").startswith("http")).select("page_id")


@query("WITH " + edges_sql("page_links") + " SELECT DISTINCT e.dst AS node, coalesce(f.src, -1) AS onward, nullif(e.dst % 2, 0) AS odd FROM edges e LEFT JOIN (SELECT DISTINCT src FROM edges) f ON e.dst IS NOT DISTINCT FROM f.src")
def op_null_safe(spark, sf):
    e = graph(spark, sf, "page_links").edges
    f = e.select(F.col("src").alias("f")).distinct()
    return e.select("dst").distinct().join(f, F.col("dst").eqNullSafe(F.col("f")), "left").select(F.col("dst").alias("node"), F.coalesce("f", F.lit(-1)).alias("onward"), F.nullif(F.col("dst") % 2, F.lit(0)).alias("odd"))


@query(f"WITH {edges_sql('part_succession')} SELECT CASE WHEN src = dst THEN 'known' WHEN {PART_ANCHOR} THEN 'anchor' ELSE 'stall' END AS kind, CAST(count(*) AS BIGINT) AS c FROM edges GROUP BY 1")
def op_case_class(spark, sf):
    kind = F.when(F.col("src") == F.col("dst"), "known").when(is_anchor(F.col("src"), 0.1, 1), "anchor").otherwise("stall")
    return graph(spark, sf, "part_succession").edges.groupBy(kind.alias("kind")).agg(F.count("*").alias("c"))


# --- joins --------------------------------------------------------------------------------------

_JOINED = f"WITH {edges_sql('part_succession')}, r AS (SELECT p_partkey AS node, k FROM part, (VALUES (1), (2)) t(k)) SELECT node, CAST(k AS INTEGER) AS k, dst FROM r JOIN edges ON src = node"
#: Requests up to this number are broadcast.
BROADCAST_ROWS = 100_000


def _requests(spark, sf):
    """Two requests at every part."""
    return load(spark, sf, "part").select(F.col("p_partkey").alias("node"), F.explode(F.array(F.lit(1), F.lit(2))).alias("k"))


def _met(spark, sf, hint):
    r, e = _requests(spark, sf), graph(spark, sf, "part_succession").edges
    if hint != "broadcast" or r.count() <= BROADCAST_ROWS:
        r = r.hint(hint)
    return r.join(e, r["node"] == e["src"]).select("node", "k", "dst")


@query(_JOINED)
def join_broadcast(spark, sf):
    return _met(spark, sf, "broadcast")


@query(_JOINED)
def join_shuffle_hash(spark, sf):
    return _met(spark, sf, "shuffle_hash")


@query(_JOINED)
def join_sort_merge(spark, sf):
    return _met(spark, sf, "merge")


@query(_JOINED)
def join_bucketed(spark, sf):
    """Requests against edges stored in buckets of src: no exchange of the edges.  One table for each
    folder, written anew by each call."""
    import hashlib

    name = f"streamwalk_edges_{hashlib.md5(sf.encode()).hexdigest()[:12]}"
    write_bucketed(graph(spark, sf, "part_succession").edges, name, 8)
    r, e = _requests(spark, sf), spark.table(name)
    return r.join(e, r["node"] == e["src"]).select("node", "k", "dst")


@query(f"WITH {edges_sql('part_succession')} SELECT src, dst, mult FROM edges WHERE {PART_ANCHOR}")
def join_semi_anchor(spark, sf):
    e = graph(spark, sf, "part_succession").edges
    anchors = load(spark, sf, "part").where(is_anchor(F.col("p_partkey"), 0.1, 1)).select(F.col("p_partkey").alias("src"))
    return e.join(anchors, "src", "left_semi")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def join_anti_unused(spark, sf):
    return load(spark, sf, "customer").join(load(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT c_custkey, CAST(count(o_orderkey) AS BIGINT) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def join_left_hop(spark, sf):
    return load(spark, sf, "customer").join(load(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT coalesce(a.k, b.k) AS k, round(abs(coalesce(a.p, 0) - coalesce(b.p, 0)), 6) AS gap FROM (SELECT c_nationkey AS k, count(*) / (SELECT count(*) FROM customer)::DOUBLE AS p FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) / (SELECT count(*) FROM supplier)::DOUBLE AS p FROM supplier GROUP BY 1) b ON a.k = b.k")
def join_full_error(spark, sf):
    def shares(t, c):
        d = load(spark, sf, t)
        return d.groupBy(F.col(c).alias("k")).agg((F.count("*") / F.lit(float(d.count()))).alias("p"))

    a, b = shares("customer", "c_nationkey"), shares("supplier", "s_nationkey").withColumnRenamed("p", "q")
    return a.join(b, "k", "full").select("k", real(F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("q", F.lit(0.0))), "gap"))


_CDF = "c AS (SELECT n_nationkey AS node, sum(n_nationkey + 1) OVER (ORDER BY n_nationkey) - (n_nationkey + 1) AS lo, sum(n_nationkey + 1) OVER (ORDER BY n_nationkey) AS hi FROM nation)"
_TOSS = coin_sql(2, "start", walk="i")


@query(f"WITH {_CDF}, t AS (SELECT i, {_TOSS} % 325 AS u FROM range(1, 201) r(i)) SELECT CAST(i AS BIGINT) AS walk_id, node FROM t JOIN c ON u >= lo AND u < hi")
def join_range_cdf(spark, sf):
    """Inverse of a running sum: tosses meet intervals through cells of 16, not all pairs."""
    n = load(spark, sf, "nation").select(F.col("n_nationkey").alias("node"), (F.col("n_nationkey") + 1).alias("w"))
    hi = F.sum("w").over(Window.orderBy("node"))  # 25 nations
    c = n.select("node", (hi - F.col("w")).alias("lo"), hi.alias("hi")).withColumn("cell", F.explode(F.sequence(F.expr("lo div 16"), F.expr("(hi - 1) div 16"))))
    t = spark.range(1, 201).select(F.col("id").alias("walk_id"), F.pmod(coin(2, "start", walk=F.col("id")), F.lit(325)).alias("u")).withColumn("cell", F.expr("u div 16"))
    return t.join(c, "cell").where("u >= lo and u < hi").select("walk_id", "node")


@query("WITH " + edges_sql("nation_trade") + ", s AS (SELECT src, dst, sum(mult) OVER o - mult AS lo, sum(mult) OVER o AS hi, sum(mult) OVER (PARTITION BY src) AS w FROM edges WINDOW o AS (PARTITION BY src ORDER BY dst % 16, dst ROWS UNBOUNDED PRECEDING)), r AS (SELECT src, max(w) AS w FROM s GROUP BY 1) SELECT r.src, s.dst FROM r JOIN s ON s.src = r.src AND (7919 * (r.src + 1)) % CAST(r.w AS BIGINT) >= s.lo AND (7919 * (r.src + 1)) % CAST(r.w AS BIGINT) < s.hi")
def join_interval_adj(spark, sf):
    from .operators.network import intervals

    s = intervals(graph(spark, sf, "nation_trade"))
    r = s.groupBy("src").agg(F.max("out_w").alias("w")).withColumn("u", F.pmod(7919 * (F.col("src") + 1), F.col("w")))
    return r.join(s, "src").where("u >= lo and u < hi").select("src", "dst")


@query("SELECT e.event_id, (SELECT max(c.event_id) FROM events c WHERE c.user_id = e.user_id AND c.event_type = 'click' AND (c.ts, c.event_id) < (e.ts, e.event_id)) AS last_click FROM events e WHERE e.event_type = 'error'")
def join_asof_event(spark, sf):
    """Last click of the user before each error: one window over the user's events, no pairs."""
    e = load(spark, sf, "events")
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("last_click", F.max(F.when(F.col("event_type") == "click", F.col("event_id"))).over(before)).where("event_type = 'error'").select("event_id", "last_click")


@query("SELECT p.event_id AS purchase, c.event_id AS click FROM events p JOIN events c ON p.user_id = c.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 1 HOUR")
def join_interval_time(spark, sf):
    e = load(spark, sf, "events").select("event_id", "user_id", "event_type", "ts")
    p, c = e.where("event_type = 'purchase'").alias("p"), e.where("event_type = 'click'").alias("c")
    return p.join(c, F.expr("p.user_id = c.user_id and c.ts <= p.ts and c.ts >= p.ts - interval 1 hour")).select(F.col("p.event_id").alias("purchase"), F.col("c.event_id").alias("click"))


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_theta_pairs(spark, sf):
    n = load(spark, sf, "nation").select("n_nationkey", "n_regionkey")
    return n.alias("a").join(n.alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_nationkey").alias("a"), F.col("b.n_nationkey").alias("b"))


@query("WITH " + edges_sql("event_transitions") + " SELECT mask, CAST(sum(CASE WHEN (mask >> src) & 1 = 1 AND (mask >> dst) & 1 = 0 THEN mult ELSE 0 END) AS BIGINT) AS cut FROM range(1, 31) t(mask), edges GROUP BY 1")
def join_cross_cuts(spark, sf):
    """All cuts of a graph of five nodes: 30 masks times 25 edges at most."""
    e = graph(spark, sf, "event_transitions").edges
    a, b = F.expr("(mask >> cast(src as int)) & 1"), F.expr("(mask >> cast(dst as int)) & 1")
    return spark.range(1, 31).withColumnRenamed("id", "mask").crossJoin(F.broadcast(e)).groupBy("mask").agg(F.sum(F.when((a == 1) & (b == 0), F.col("mult")).otherwise(0)).alias("cut"))


@query("SELECT CAST(count(*) AS BIGINT) AS arcs FROM (" + BUILDERS["copurchase"][1] + ")")
def join_self_copurchase(spark, sf):
    return graph(spark, sf, "copurchase").edges.agg(F.count("*").alias("arcs"))


@query("WITH " + edges_sql("nation_trade") + ", r AS (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) AS k FROM edges) SELECT src, CAST(k AS INTEGER) AS k, dst FROM r WHERE k <= 3")
def join_lateral_draws(spark, sf):
    lists = graph(spark, sf, "nation_trade").edges.groupBy("src").agg(F.sort_array(F.collect_list("dst")).alias("all"))
    return lists.select("src", F.posexplode(F.slice("all", 1, 3)).alias("k", "dst")).select("src", (F.col("k") + 1).alias("k"), "dst")


# --- aggregates ---------------------------------------------------------------------------------


@query(PARTS + "SELECT src AS node, CAST(count(*) AS BIGINT) AS neighbours, CAST(sum(mult) AS BIGINT) AS degree FROM edges GROUP BY 1")
def agg_degree(spark, sf):
    return graph(spark, sf, "part_succession").edges.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("neighbours"), F.sum("mult").alias("degree"))


@query(PARTS + "SELECT CAST(count(DISTINCT node) AS BIGINT) AS n FROM (SELECT src AS node FROM edges UNION ALL SELECT dst FROM edges)")
def agg_distinct_nodes(spark, sf):
    e = graph(spark, sf, "part_succession").edges
    return e.select("src").unionByName(e.select(F.col("dst").alias("src"))).agg(F.countDistinct("src").alias("n"))


@query("SELECT true AS ok")
def agg_approx_nodes(spark, sf):
    e = graph(spark, sf, "part_succession").edges
    return e.agg((F.abs(F.approx_count_distinct("src", 0.02) - F.countDistinct("src")) <= 0.1 * F.countDistinct("src")).alias("ok"))


@query(PARTS + f"SELECT src, arg_min(dst, ({coin_sql(3, 'draw', node='src', step='dst')}, dst)) AS dst FROM edges GROUP BY 1")
def agg_minby_draw(spark, sf):
    return graph(spark, sf, "part_succession").edges.groupBy("src").agg(F.min_by("dst", F.struct(coin(3, "draw", node=F.col("src"), step=F.col("dst")), "dst")).alias("dst"))


@query(TRADE + "SELECT src, list(dst ORDER BY dst) AS neighbours FROM edges GROUP BY 1")
def agg_collect_adj(spark, sf):
    return graph(spark, sf, "nation_trade").edges.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("neighbours"))


@query("SELECT user_id, CAST(count(*) FILTER (event_type = 'click') AS BIGINT) AS clicks, CAST(sum(CASE WHEN event_type = 'error' THEN 1 ELSE 0 END) AS BIGINT) AS errors FROM events GROUP BY 1")
def agg_filter_clause(spark, sf):
    return load(spark, sf, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("clicks"), n64(F.sum(F.when(F.col("event_type") == "error", 1).otherwise(0)), "errors"))


_TRADED = "SELECT n_regionkey AS region, n_nationkey AS nation, c_mktsegment AS segment, c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey"


def _traded(spark, sf):
    return load(spark, sf, "customer").join(load(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("n_regionkey").alias("region"), F.col("n_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"))


@query(f"SELECT region, segment, CAST(count(*) AS BIGINT) AS c FROM ({_TRADED}) GROUP BY GROUPING SETS ((region), (segment), ())")
def agg_grouping_sets(spark, sf):
    _traded(spark, sf).createOrReplaceTempView("sw_traded")
    return spark.sql("SELECT region, segment, count(*) AS c FROM sw_traded GROUP BY GROUPING SETS ((region), (segment), ())")


@query(f"SELECT region, segment, CAST(grouping_id(region, segment) AS BIGINT) AS level, CAST(count(*) AS BIGINT) AS c FROM ({_TRADED}) GROUP BY CUBE (region, segment)")
def agg_cube(spark, sf):
    return _traded(spark, sf).cube("region", "segment").agg(n64(F.grouping_id(), "level"), F.count("*").alias("c"))


@query(f"SELECT region, nation, CAST(count(*) AS BIGINT) AS c FROM ({_TRADED}) GROUP BY ROLLUP (region, nation)")
def agg_rollup(spark, sf):
    return _traded(spark, sf).rollup("region", "nation").agg(F.count("*").alias("c"))


@query("WITH " + edges_sql("event_transitions") + " SELECT src, " + ", ".join(f"CAST(coalesce(sum(mult) FILTER (dst = {k}), 0) AS BIGINT) AS d{k}" for k in range(5)) + " FROM edges GROUP BY 1")
def agg_pivot(spark, sf):
    p = graph(spark, sf, "event_transitions").edges.groupBy("src").pivot("dst", list(range(5))).sum("mult")
    return p.select("src", *[n64(F.coalesce(F.col(f"`{k}`"), F.lit(0)), f"d{k}") for k in range(5)])


_DEG = "SELECT sum(mult) AS d FROM edges GROUP BY src"


def _deg(spark, sf):
    return graph(spark, sf, "part_succession").edges.groupBy("src").agg(F.sum("mult").alias("d"))


@query(PARTS + f"SELECT round(quantile_cont(CAST(d AS DOUBLE), 0.5), 6) AS median, round(quantile_cont(CAST(d AS DOUBLE), 0.9), 6) AS p90 FROM ({_DEG})")
def agg_percentiles(spark, sf):
    return _deg(spark, sf).agg(real(F.percentile("d", F.lit(0.5)), "median"), real(F.percentile("d", F.lit(0.9)), "p90"))


@query(PARTS + f"SELECT round(avg(d), 6) AS mean, round(var_pop(CAST(d AS DOUBLE)), 6) AS variance, CAST(sum(d * d) AS BIGINT) AS second FROM ({_DEG})")
def agg_moments(spark, sf):
    return _deg(spark, sf).agg(real(F.avg("d"), "mean"), real(F.var_pop("d"), "variance"), n64(F.sum(F.col("d") * F.col("d")), "second"))


@query("SELECT CAST(sum(c * (c - 1) / 2) AS BIGINT) AS pairs FROM (SELECT count(*) AS c FROM lineitem GROUP BY l_partkey)")
def agg_collisions(spark, sf):
    c = load(spark, sf, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("c"))
    return c.agg(n64(F.sum(F.col("c") * (F.col("c") - 1) / 2), "pairs"))


@query("SELECT n_regionkey, CAST(bit_or(CAST(1 AS BIGINT) << n_nationkey) AS BIGINT) AS mask FROM nation GROUP BY 1")
def agg_bitor_cut(spark, sf):
    return load(spark, sf, "nation").groupBy("n_regionkey").agg(F.bit_or(F.expr("1L << n_nationkey")).alias("mask"))


@query("SELECT user_id, event_type, CAST(count(*) AS BIGINT) AS c FROM events GROUP BY 1, 2")
def agg_map(spark, sf):
    """Counts gathered in one map per user, then taken apart again."""
    per = load(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("c"))
    return per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "c"))).alias("m")).select("user_id", F.explode("m").alias("event_type", "c"))


# --- windows, order, sets -----------------------------------------------------------------------


@query("SELECT event_id, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS next FROM events")
def win_lead_edges(spark, sf):
    return load(spark, sf, "events").select("event_id", F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("next"))


@query("SELECT event_id, round(value - lag(value, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id), 6) AS change FROM events")
def win_lag_dist(spark, sf):
    return load(spark, sf, "events").select("event_id", real(F.col("value") - F.lag("value", 2).over(Window.partitionBy("user_id").orderBy("ts", "event_id")), "change"))


_RANKED = "(SELECT n_regionkey, n_nationkey, (n_nationkey * 7) % 10 AS v FROM nation)"


@query(f"SELECT n_nationkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS d, round(percent_rank() OVER w, 6) AS p, CAST(ntile(2) OVER (PARTITION BY n_regionkey ORDER BY v, n_nationkey) AS INTEGER) AS t FROM {_RANKED} WINDOW w AS (PARTITION BY n_regionkey ORDER BY v)")
def win_rank_nodes(spark, sf):
    n = load(spark, sf, "nation").withColumn("v", (F.col("n_nationkey") * 7) % 10)
    w = Window.partitionBy("n_regionkey").orderBy("v")
    return n.select("n_nationkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), real(F.percent_rank().over(w), "p"), F.ntile(2).over(Window.partitionBy("n_regionkey").orderBy("v", "n_nationkey")).alias("t"))


@query("SELECT o_orderkey, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS INTEGER) AS ordinal FROM orders")
def win_alloc_hops(spark, sf):
    return load(spark, sf, "orders").select("o_orderkey", F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderkey")).alias("ordinal"))


@query("SELECT n_nationkey, CAST(sum(n_nationkey + 1) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS run FROM nation")
def win_cdf(spark, sf):
    w = Window.partitionBy("n_regionkey").orderBy("n_nationkey").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, sf, "nation").select("n_nationkey", n64(F.sum(F.col("n_nationkey") + 1).over(w), "run"))


@query(TRADE + "SELECT src, dst, CAST(sum(mult) OVER (PARTITION BY src ORDER BY dst) - mult AS BIGINT) AS lo FROM edges")
def win_adj_intervals(spark, sf):
    e = graph(spark, sf, "nation_trade").edges
    return e.select("src", "dst", n64(F.sum("mult").over(Window.partitionBy("src").orderBy("dst")) - F.col("mult"), "lo"))


@query("SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY CAST(epoch(ts) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS BIGINT) AS c FROM events")
def win_range_time(spark, sf):
    """Events of the user in the hour before each, times rounded to the nearest second, halves to the even one."""
    seconds = F.rint(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(1e6)).cast("long")
    e = load(spark, sf, "events").withColumn("s", seconds)
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)).alias("c"))


@query("SELECT DISTINCT user_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l, nth_value(event_id, 2) OVER w AS s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load(spark, sf, "events").select("user_id", F.first("event_id").over(w).alias("f"), F.last("event_id").over(w).alias("l"), F.nth_value("event_id", 2).over(w).alias("s")).distinct()


@query(TRADE + "SELECT src, dst FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY mult DESC, dst) AS r FROM edges) WHERE r <= 2")
def win_topk_group(spark, sf):
    e = graph(spark, sf, "nation_trade").edges
    return e.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("mult"), "dst"))).where("r <= 2").select("src", "dst")


@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey")
def sort_total(spark, sf):
    return load(spark, sf, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey")


@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20")
def topk_global(spark, sf):
    return load(spark, sf, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").limit(20)


@query("SELECT p_partkey FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10 OFFSET 10")
def limit_offset(spark, sf):
    return load(spark, sf, "part").orderBy(F.desc("p_retailprice"), "p_partkey").select("p_partkey").offset(10).limit(10)


@query("WITH " + edges_sql("nation_trade") + " SELECT src AS a, dst AS b FROM edges UNION SELECT dst, src FROM edges")
def set_union_both(spark, sf):
    e = graph(spark, sf, "nation_trade").edges
    return e.select(F.col("src").alias("a"), F.col("dst").alias("b")).union(e.select("dst", "src")).distinct()


@query("SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def set_intersect(spark, sf):
    return load(spark, sf, "customer").select(F.col("c_nationkey").alias("k")).intersect(load(spark, sf, "supplier").select("s_nationkey"))


@query("SELECT p_partkey AS k FROM part EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity > 40")
def set_except(spark, sf):
    return load(spark, sf, "part").select(F.col("p_partkey").alias("k")).subtract(load(spark, sf, "lineitem").where("l_quantity > 40").select("l_partkey"))


# --- functions ----------------------------------------------------------------------------------


@query("SELECT page_id, href, regexp_extract(url, '^https?://([^/]*)', 1) AS host, CAST(len(href) - len(replace(href, '/', '')) AS INTEGER) AS depth FROM (SELECT page_id, url, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)")
def fn_string_links(spark, sf):
    links = page_links(load(spark, sf, "pages"))
    return links.select("page_id", "href", F.regexp_extract("url", "^https?://([^/]*)", 1).alias("host"), (F.length("href") - F.length(F.replace("href", F.lit("/"), F.lit("")))).alias("depth"))


@query("SELECT term, CAST(count(*) AS BIGINT) AS c FROM (SELECT unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS term FROM documents) WHERE term <> '' GROUP BY 1")
def fn_string_terms(spark, sf):
    return load(spark, sf, "documents").select(F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("term")).where("term <> ''").groupBy("term").agg(F.count("*").alias("c"))


@query("SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(count(*) AS BIGINT) AS c, CAST(max(CAST(o_orderdate AS DATE) - DATE '1970-01-01') AS INTEGER) AS last FROM orders GROUP BY 1")
def fn_date_chain(spark, sf):
    o = load(spark, sf, "orders")
    return o.groupBy(F.to_date(F.date_trunc("month", "o_orderdate")).alias("month")).agg(F.count("*").alias("c"), F.max(F.datediff(F.to_date("o_orderdate"), F.lit("1970-01-01"))).alias("last"))


@query("""SELECT CAST(l AS BIGINT) AS l, CAST(count(*) AS BIGINT) AS parts, round(3 * sqrt(l), 6) AS bill, CAST(ceil(sqrt(l)) AS BIGINT) AS w, round(ln(l), 6) AS log_l, round(pow(l, 0.75), 6) AS heavy
    FROM (SELECT l_partkey, count(*) AS l FROM lineitem GROUP BY 1) GROUP BY l""")
def fn_math_bills(spark, sf):
    """Bills of walks as long as parts have lines."""
    lengths = load(spark, sf, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("l")).groupBy("l").agg(F.count("*").alias("parts"))
    l = F.col("l").cast("double")
    return lengths.select("l", "parts", real(3 * F.sqrt(l), "bill"), n64(F.ceil(F.sqrt(l)), "w"), real(F.log(l), "log_l"), real(F.pow(l, F.lit(0.75)), "heavy"))


@query("SELECT user_id, CAST(sum(CASE WHEN (r - 1) % 3 = 0 THEN 1 ELSE 0 END) AS INTEGER) AS used FROM (SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS r FROM events) GROUP BY 1")
def fn_array_fold(spark, sf):
    """Count one, skip two: a fold over each user's events."""
    seq = load(spark, sf, "events").groupBy("user_id").agg(F.collect_list("event_id").alias("a"))
    return seq.select("user_id", F.expr("aggregate(a, named_struct('skip', 0, 'n', 0), (s, x) -> if(s.skip > 0, named_struct('skip', s.skip - 1, 'n', s.n), named_struct('skip', 2, 'n', s.n + 1))).n").alias("used"))


@query(TRADE + "SELECT src, CAST(sum(mult * 2) AS BIGINT) AS doubled, CAST(count(*) FILTER (mult > 2) AS INTEGER) AS often, bool_or(dst = src) AS loop FROM edges GROUP BY 1")
def fn_array_hof(spark, sf):
    a = graph(spark, sf, "nation_trade").edges.groupBy("src").agg(F.collect_list(F.struct("dst", "mult")).alias("a"))
    return a.select("src", F.expr("aggregate(transform(a, x -> x.mult * 2), 0L, (s, x) -> s + x)").alias("doubled"), F.expr("size(filter(a, x -> x.mult > 2))").alias("often"), F.expr("exists(a, x -> x.dst = src)").alias("loop"))


@query("SELECT n_regionkey, k, CAST(sum(v) AS BIGINT) AS v FROM (SELECT n_regionkey, n_nationkey % 2 AS k, 1 AS v FROM nation UNION ALL SELECT n_regionkey, n_nationkey % 3, 1 FROM nation) GROUP BY 1, 2")
def fn_map_ops(spark, sf):
    """Two count maps per region merged key by key."""
    n = load(spark, sf, "nation")

    def counted(m, alias):
        per = n.groupBy("n_regionkey", (F.col("n_nationkey") % m).alias("k")).agg(F.count("*").alias("v"))
        return per.groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("k", "v"))).alias(alias))

    both = counted(2, "a").join(counted(3, "b"), "n_regionkey")
    merged = F.expr("map_zip_with(map_concat(a, map()), b, (k, x, y) -> coalesce(x, 0L) + coalesce(y, 0L))")
    return both.select("n_regionkey", F.explode(merged).alias("k", "v"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json_props(spark, sf):
    return event_values(load(spark, sf, "events"))


@query("SELECT n_regionkey, CAST(row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) - 1 AS INTEGER) AS seg, n_nationkey, n_name FROM nation")
def fn_struct_nested(spark, sf):
    a = load(spark, sf, "nation").groupBy("n_regionkey").agg(F.sort_array(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("s"))
    return a.select("n_regionkey", F.posexplode("s").alias("seg", "x")).select("n_regionkey", "seg", "x.n_nationkey", "x.n_name")


@query(f"SELECT p_partkey, {coin_sql(9, 'hop', phase='1', walk='2', node='p_partkey', ordinal='3', step='4')} AS u FROM part")
def fn_hash_portable(spark, sf):
    return load(spark, sf, "part").select("p_partkey", coin(9, "hop", phase=1, walk=2, node=F.col("p_partkey"), ordinal=3, step=4).alias("u"))


@query("WITH RECURSIVE w(step, node) AS (SELECT 0, 0 UNION ALL SELECT step + 1, (node * 7 + 3) % 25 FROM w WHERE step < 30) SELECT step, node FROM w")
def sql_recursive_walk(spark, sf):
    return spark.sql("WITH RECURSIVE w(step, node) AS (SELECT 0, 0 UNION ALL SELECT step + 1, (node * 7 + 3) % 25 FROM w WHERE step < 30) SELECT step, node FROM w")


@query("SELECT s_suppkey FROM supplier s WHERE s_acctbal > (SELECT avg(s_acctbal) FROM supplier t WHERE t.s_nationkey = s.s_nationkey)")
def subq_correlated(spark, sf):
    load(spark, sf, "supplier").createOrReplaceTempView("sw_supplier")
    return spark.sql("SELECT s_suppkey FROM sw_supplier s WHERE s_acctbal > (SELECT avg(s_acctbal) FROM sw_supplier t WHERE t.s_nationkey = s.s_nationkey)")


@query("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderpriority = '1-URGENT') AND NOT EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'P')")
def subq_exists(spark, sf):
    load(spark, sf, "customer").createOrReplaceTempView("sw_customer")
    load(spark, sf, "orders").createOrReplaceTempView("sw_orders")
    return spark.sql("SELECT c_custkey FROM sw_customer c WHERE EXISTS (SELECT 1 FROM sw_orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderpriority = '1-URGENT') AND NOT EXISTS (SELECT 1 FROM sw_orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'P')")


@query(f"SELECT p_partkey FROM part WHERE {coin_sql(1, 'anchor', node='p_partkey')} < {threshold(0.25)}")
def sql_is_anchor(spark, sf):
    register(spark)
    load(spark, sf, "part").createOrReplaceTempView("sw_part")
    return spark.sql("SELECT p_partkey FROM sw_part WHERE is_anchor(p_partkey, 0.25D, 1)")


@query(f"SELECT p_partkey, {coin_sql(1, 'draw', node='p_partkey')} AS u FROM part")
def udf_coin(spark, sf):
    """The toss as a pandas function; equal to the native one."""
    from .functions.udfs import coin_udf

    return load(spark, sf, "part").select("p_partkey", coin_udf(1, "draw")(F.col("p_partkey")).alias("u"))


@query("SELECT CAST(0 AS BIGINT) AS violations")
def udaf_reservoir(spark, sf):
    from .functions.udfs import reservoir

    e = graph(spark, sf, "event_transitions").edges
    drawn = e.groupBy("src").agg(reservoir("dst", "mult").alias("s")).select("src", F.explode("s").alias("dst"))
    return drawn.join(e, ["src", "dst"], "left_anti").agg(F.count("*").alias("violations"))


@query("SELECT CAST(i AS BIGINT) AS step, CAST((3 * i) % 25 AS BIGINT) AS node FROM range(0, 41) t(i)")
def udtf_chain(spark, sf):
    from .functions.udfs import register_udtfs

    register_udtfs(spark)
    return spark.sql("SELECT step, node FROM sw_chain(0, 40, 3, 25)")


@query("SELECT CAST(l AS BIGINT) AS l, round(3 * sqrt(l / 1.0::DOUBLE), 6) AS passes FROM (VALUES (64), (100), (200)) t(l)")
def udtf_cost(spark, sf):
    from .functions.udfs import register_udtfs

    register_udtfs(spark)
    return spark.sql("SELECT t.l, round(t.passes, 6) AS passes FROM VALUES (64), (100), (200) AS v(x), LATERAL sw_cost(CAST(v.x AS BIGINT), 1.0D) t")


@query(TRADE + "SELECT kind, CAST(count(*) AS BIGINT) AS arcs, CAST(sum(mult) AS BIGINT) AS weight FROM edges, (VALUES ('csv'), ('json'), ('orc'), ('parquet'), ('text')) k(kind) GROUP BY 1")
def sink_roundtrip(spark, sf):
    """Edges written and read again in each format."""
    from .sources.scratch import Scratch

    scratch, e, out = Scratch(spark, "formats"), graph(spark, sf, "nation_trade").edges, None
    for kind in ("csv", "json", "orc", "parquet", "text"):
        path = f"{scratch.path}/{kind}"
        if kind == "text":
            e.select(F.concat_ws(" ", "src", "dst", "mult").alias("value")).write.text(path)
        else:
            write_edges(e, path, kind)
        back = read_edges(spark, path, kind).groupBy(F.lit(kind).alias("kind")).agg(F.count("*").alias("arcs"), F.sum("mult").alias("weight"))
        out = back if out is None else out.unionByName(back)
    return out


@query("SELECT CAST(i AS BIGINT) AS src, CAST((i + 1) % 40 AS BIGINT) AS dst FROM range(40) t(i) UNION ALL SELECT CAST((i + 1) % 40 AS BIGINT), CAST(i AS BIGINT) FROM range(40) t(i)")
def src_datasource(spark, sf):
    from .sources.generator import GraphSource

    spark.dataSource.register(GraphSource)
    return spark.read.format("streamwalk_graph").option("shape", "cycle").option("n", 40).load().select("src", "dst")


