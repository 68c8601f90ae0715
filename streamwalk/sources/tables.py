"""The given tables, and edge lists in other formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE = T.StructType([T.StructField("src", T.LongType(), False), T.StructField("dst", T.LongType(), False), T.StructField("mult", T.LongType(), True)])


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", **options) -> DataFrame:
    """Edges (src, dst, mult) from parquet, csv, json, orc or blank-separated text; mult is 1 if absent."""
    if kind == "text":
        parts = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).where(F.length(F.trim("value")) > 0)
        return rows.select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"), F.coalesce(F.try_element_at(parts, F.lit(3)).cast("long"), F.lit(1)).alias("mult"))
    return spark.read.format(kind).schema(EDGE).options(**options).load(path).withColumn("mult", F.coalesce("mult", F.lit(1)))


def write_edges(edges: DataFrame, path: str, kind: str = "parquet", **options) -> None:
    edges.select("src", "dst", "mult").write.format(kind).options(**options).mode("overwrite").save(path)


def write_bucketed(edges: DataFrame, name: str, buckets: int) -> None:
    """A table bucketed and sorted by src: later joins on src need no exchange on this side."""
    edges.write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(name)


def page_links(pages: DataFrame) -> DataFrame:
    """page_id, url, href: the links of each page's HTML."""
    hrefs = F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))
    return pages.select("page_id", "url", F.explode(hrefs).alias("href"))


def event_values(events: DataFrame) -> DataFrame:
    """event_id and the number k from the JSON in props, parsed with a declared schema."""
    return events.select("event_id", F.from_json("props", "k BIGINT")["k"].alias("k"))
