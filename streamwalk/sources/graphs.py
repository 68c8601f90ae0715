"""Edge streams and the graphs built from the given tables.

Every builder comes with the DuckDB SQL that makes the same edges.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import load, page_links


@dataclass(frozen=True)
class EdgeStream:
    """Edges (src, dst, mult) in no order, and what happens at dead ends.

    ``sink_policy``: reset (jump to a uniform node), self_loop, absorb (stay, and the walk is over) or
    error.  ``reset`` is the chance of a jump before any step; jumps are made in the draw and never
    stored as edges.  Undirected graphs hold both orientations.
    """

    edges: DataFrame
    directed: bool = True
    sink_policy: str = "self_loop"
    reset: float = 0.0
    name: str = "graph"
    tables: dict = field(default_factory=dict, compare=False, repr=False)

    def __post_init__(self):
        if self.sink_policy not in ("reset", "self_loop", "absorb", "error"):
            raise ValueError(f"unknown sink policy {self.sink_policy}")
        if not 0 <= self.reset < 1:
            raise ValueError("reset must be in [0, 1)")

    def with_(self, **changes) -> EdgeStream:
        return replace(self, tables={}, **changes)

    def nodes(self) -> DataFrame:
        """All nodes, those without out-edges too."""
        return self.edges.select(F.col("src").alias("node")).unionByName(self.edges.select(F.col("dst").alias("node"))).distinct()


def collapse(pairs: DataFrame) -> DataFrame:
    """Repeated (src, dst) rows as one with their number."""
    return pairs.groupBy("src", "dst").agg(F.count("*").alias("mult"))


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "mult").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "mult"))


def encode_labels(pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """String ends as numbers in order of the label; returns (edges, labels).

    The dictionary is numbered by range partitions, so no task holds all labels.
    """
    from ..operators.ranking import numbered

    labels = numbered(pairs.select(F.col("src").alias("label")).unionByName(pairs.select(F.col("dst").alias("label"))).distinct(), "label", "node")
    coded = pairs.join(labels.select(F.col("label").alias("src"), F.col("node").alias("s")), "src").join(labels.select(F.col("label").alias("dst"), F.col("node").alias("d")), "dst")
    return collapse(coded.select(F.col("s").alias("src"), F.col("d").alias("dst"))), labels


# --- builders: name -> (Spark function, DuckDB SQL of src, dst, mult) ---------------------------


def part_succession_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    return line.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(order).alias("dst")).where("dst is not null")


def part_succession(spark, sf_dir):
    return collapse(part_succession_raw(spark, sf_dir))


def copurchase(spark, sf_dir):
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    pairs = line.alias("a").join(line.alias("b"), "l_orderkey").where("a.l_partkey <> b.l_partkey")
    return pairs.select(F.col("a.l_partkey").alias("src"), F.col("b.l_partkey").alias("dst")).distinct().withColumn("mult", F.lit(1).cast("long"))


def user_handoff(spark, sf_dir):
    events = load(spark, sf_dir, "events")
    order = Window.partitionBy("event_type").orderBy("ts", "event_id")
    return collapse(events.select(F.col("user_id").alias("src"), F.lead("user_id").over(order).alias("dst")).where("dst is not null"))


def event_pairs(spark, sf_dir):
    events = load(spark, sf_dir, "events")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return events.select(F.col("event_type").alias("src"), F.lead("event_type").over(order).alias("dst")).where("dst is not null")


def event_transitions(spark, sf_dir):
    return encode_labels(event_pairs(spark, sf_dir))[0]


def page_pairs(spark, sf_dir):
    return page_links(load(spark, sf_dir, "pages")).select(F.concat(F.lit("p"), F.format_string("%012d", "page_id")).alias("src"), F.col("href").alias("dst")).distinct()


def page_paths(spark, sf_dir):
    return encode_labels(page_pairs(spark, sf_dir))[0]


def host_pairs(spark, sf_dir):
    return page_links(load(spark, sf_dir, "pages")).select(F.regexp_extract("url", r"^https?://([^/]*)", 1).alias("src"), F.col("href").alias("dst")).distinct()


def host_paths(spark, sf_dir):
    return encode_labels(host_pairs(spark, sf_dir))[0]


def term_pairs(spark, sf_dir):
    words = F.explode(F.array_distinct(F.split(F.lower("text"), "[^a-z]+")))
    return load(spark, sf_dir, "documents").select(F.col("doc_id"), words.alias("term")).where("term <> ''")


def doc_term(spark, sf_dir):
    """Documents are nodes by id, terms follow from a billion up in order of the term."""
    from ..operators.ranking import numbered

    pairs = term_pairs(spark, sf_dir)
    terms = numbered(pairs.select("term").distinct(), "term", "t")
    return both_ways(pairs.join(terms, "term").select(F.col("doc_id").alias("src"), (F.col("t") + 1_000_000_000).alias("dst"), F.lit(1).cast("long").alias("mult")))


def cust_part(spark, sf_dir):
    line, orders = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    pairs = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("src"), (F.col("l_partkey") + 1_000_000_000).alias("dst")).distinct()
    return both_ways(pairs.withColumn("mult", F.lit(1).cast("long")))


def nation_trade(spark, sf_dir):
    line, orders = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey"), load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    supp, cust = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    rows = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(supp, F.col("l_suppkey") == F.col("s_suppkey")).join(cust, F.col("o_custkey") == F.col("c_custkey"))
    return collapse(rows.select(F.col("s_nationkey").cast("long").alias("src"), F.col("c_nationkey").cast("long").alias("dst")))


def region_cliques(spark, sf_dir):
    n = load(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("k"), "n_regionkey")
    inside = n.alias("a").join(n.alias("b"), F.col("a.n_regionkey") == F.col("b.n_regionkey")).where("a.k <> b.k").select(F.col("a.k").alias("src"), F.col("b.k").alias("dst"))
    bridge = n.where("k < 4").select(F.col("k").alias("src"), (F.col("k") + 1).alias("dst"))
    return inside.unionByName(bridge).unionByName(bridge.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct().withColumn("mult", F.lit(1).cast("long"))


def nation_cycle(spark, sf_dir, n: int = 25):
    k = load(spark, sf_dir, "nation").where(F.col("n_nationkey") < n).select(F.col("n_nationkey").cast("long").alias("src"))
    ring = k.select("src", F.pmod(F.col("src") + 1, F.lit(n)).alias("dst"), F.lit(1).cast("long").alias("mult"))
    return both_ways(ring)


def knn(spark, sf_dir, k: int = 8):
    """Each vector's k best dot products over all pairs, then both ways."""
    from ..operators.neighbours import nearest

    top = nearest(load(spark, sf_dir, "embeddings"), k)
    return top.unionByName(top.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct().withColumn("mult", F.lit(1).cast("long"))


def day_chain(spark, sf_dir):
    days = load(spark, sf_dir, "orders").select(F.datediff(F.to_date("o_orderdate"), F.lit("1970-01-01")).cast("long").alias("src")).distinct()
    links = days.alias("a").join(days.select((F.col("src") - 1).alias("src")).alias("b"), "src").select("src", (F.col("src") + 1).alias("dst"), F.lit(1).cast("long").alias("mult"))
    return both_ways(links)


def dialogue(spark, sf_dir):
    c = load(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"))
    return c.join(c.select((F.col("src") - 1).alias("src")), "src").select("src", (F.col("src") + 1).alias("dst"), F.lit(1).cast("long").alias("mult"))


def duplicate_docs(spark, sf_dir):
    """Each document with an equal text points at the smallest such doc_id; a star, not all pairs."""
    d = load(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("h"))
    first = d.groupBy("h").agg(F.min("doc_id").alias("dst"), F.count("*").alias("n")).where("n > 1")
    return both_ways(d.join(first, "h").where("doc_id <> dst").select(F.col("doc_id").alias("src"), "dst", F.lit(1).cast("long").alias("mult")))


_ENCODED = """WITH p AS ({pairs}), l AS (SELECT label, row_number() OVER (ORDER BY label) - 1 AS node FROM (SELECT src AS label FROM p UNION SELECT dst FROM p))
SELECT CAST(a.node AS BIGINT) AS src, CAST(b.node AS BIGINT) AS dst, CAST(count(*) AS BIGINT) AS mult FROM p JOIN l a ON p.src = a.label JOIN l b ON p.dst = b.label GROUP BY 1, 2"""
_COUNTED = "SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, CAST(count(*) AS BIGINT) AS mult FROM ({pairs}) WHERE dst IS NOT NULL GROUP BY 1, 2"
_TWO_WAY = "WITH p AS ({pairs}) SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, CAST(1 AS BIGINT) AS mult FROM (SELECT src, dst FROM p UNION ALL SELECT dst, src FROM p)"
_HREFS = "SELECT page_id, url, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages"
_DAYS = "SELECT DISTINCT CAST(o_orderdate AS DATE) - DATE '1970-01-01' AS d FROM orders"

BUILDERS = {
    "part_succession": (part_succession, _COUNTED.format(pairs="SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem")),
    "copurchase": (copurchase, "SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst, CAST(1 AS BIGINT) AS mult FROM lineitem a JOIN lineitem b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey"),
    "user_handoff": (user_handoff, _COUNTED.format(pairs="SELECT user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst FROM events")),
    "event_transitions": (event_transitions, _ENCODED.format(pairs="SELECT * FROM (SELECT event_type AS src, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL")),
    "page_links": (page_paths, _ENCODED.format(pairs=f"SELECT DISTINCT 'p' || lpad(CAST(page_id AS VARCHAR), 12, '0') AS src, href AS dst FROM ({_HREFS})")),
    "host_links": (host_paths, _ENCODED.format(pairs=f"SELECT DISTINCT regexp_extract(url, '^https?://([^/]*)', 1) AS src, href AS dst FROM ({_HREFS})")),
    "doc_term": (doc_term, _TWO_WAY.format(pairs="""SELECT doc_id AS src, 1000000000 + t AS dst FROM (SELECT doc_id, term, dense_rank() OVER (ORDER BY term) - 1 AS t FROM
        (SELECT DISTINCT doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS term FROM documents) WHERE term <> '')""")),
    "cust_part": (cust_part, _TWO_WAY.format(pairs="SELECT DISTINCT o_custkey AS src, l_partkey + 1000000000 AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey")),
    "nation_trade": (nation_trade, _COUNTED.format(pairs="SELECT s_nationkey AS src, c_nationkey AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey")),
    "region_cliques": (region_cliques, """WITH p AS (SELECT n_nationkey AS src, n_nationkey + 1 AS dst FROM nation WHERE n_nationkey < 4)
        SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, CAST(1 AS BIGINT) AS mult FROM (SELECT a.n_nationkey AS src, b.n_nationkey AS dst FROM nation a JOIN nation b USING (n_regionkey)
        WHERE a.n_nationkey <> b.n_nationkey UNION SELECT src, dst FROM p UNION SELECT dst, src FROM p)"""),
    "nation_cycle": (nation_cycle, _TWO_WAY.format(pairs="SELECT n_nationkey AS src, (n_nationkey + 1) % 25 AS dst FROM nation")),
    "knn": (knn, """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings),
        s AS (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_sum(list_transform(list_zip(a.e, b.e), lambda p: p[1] * p[2])) DESC, b.vec_id) AS r
              FROM v a JOIN v b ON a.vec_id <> b.vec_id), t AS (SELECT src, dst FROM s WHERE r <= 8)
        SELECT src, dst, CAST(1 AS BIGINT) AS mult FROM (SELECT src, dst FROM t UNION SELECT dst, src FROM t)"""),
    "day_chain": (day_chain, _TWO_WAY.format(pairs=f"SELECT a.d AS src, b.d AS dst FROM ({_DAYS}) a JOIN ({_DAYS}) b ON b.d = a.d + 1")),
    "dialogue": (dialogue, "SELECT a.conv_id * 1000 + a.turn AS src, a.conv_id * 1000 + a.turn + 1 AS dst, CAST(1 AS BIGINT) AS mult FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1"),
    "duplicate_docs": (duplicate_docs, _TWO_WAY.format(pairs="SELECT doc_id AS src, first AS dst FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY md5(text)) AS first FROM documents) WHERE doc_id <> first")),
}
#: Graphs that hold both orientations.
UNDIRECTED = {"copurchase", "doc_term", "cust_part", "region_cliques", "nation_cycle", "knn", "day_chain", "duplicate_docs"}


def graph(spark: SparkSession, sf_dir: str, name: str, **options) -> EdgeStream:
    return EdgeStream(BUILDERS[name][0](spark, sf_dir), directed=name not in UNDIRECTED, name=name, **options)
