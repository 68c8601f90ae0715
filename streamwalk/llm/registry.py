"""Queries of the corpus operators, with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .common import table


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score and prediction of every document, trained outside of the held-out fifth."""
    from .toxicity import toxicity

    return toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_prefix_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Number and digests of ids and decoded bytes of every document."""
    from streamwalk import _tokenizer_assets

    from .prefix_bpe import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op1_web_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A WARC record per page, read back: digests, lengths, responses and revisits."""
    from .web_archive import archive_pages

    return archive_pages(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op2_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of all documents in seekable files in order of doc_id, read back."""
    from streamwalk import _tokenizer_assets

    from ..sources.scratch import Scratch
    from .token_files import read_token_files, write_token_files

    docs = table(spark, sf_dir, "documents")
    manifest = write_token_files(docs, Scratch(spark, "tokens"), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN, end_id=2, vocabulary=50_257)
    return read_token_files(manifest)


def op5_mtree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ten greatest integer inner products of each hundredth vector."""
    from .mtree import top_products

    return top_products(table(spark, sf_dir, "embeddings"), every=100, k=10, scale=1024)


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document, links at 3 bits."""
    from .simhash import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), words=3, radius=3)


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words that the mix takes of each document; the copies counted are those that the tree dealt to shards."""
    from .mixing import mix_sizes

    return mix_sizes(table(spark, sf_dir, "documents"), shards=8, seed=7).drop("shards")


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of each document, those cut as repeats, and the digest of what is kept."""
    from .common import narrow
    from .substring_dedup import RepeatedPassages

    return RepeatedPassages(narrow(table(spark, sf_dir, "documents"), "doc_id", "text"), window=13).digests()


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shard and slot of every document under the law of equal bytes."""
    from .sharding import shard_documents

    return shard_documents(table(spark, sf_dir, "documents"), shards=8)


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base counts and the verdict of base rules and outlier test on every document."""
    from .quality_rules import quality

    return quality(table(spark, sf_dir, "documents"))


def queries():
    found = [op1_web_archive, op2_token_files, op3_mixing, op4_substring_dedup, op5_mtree, op6_simhash, op7_toxicity, op8_prefix_bpe, op9_sharding, op10_quality_rules]
    return {f.__name__: f for f in found}


#: Of equal payloads of 100 bytes and more the smallest page_id is the response.
OP1_SQL = """
WITH p AS (SELECT CAST(page_id AS BIGINT) AS page_id, encode(coalesce(html, '')) AS body FROM pages),
     q AS (SELECT page_id, CAST(octet_length(body) AS BIGINT) AS payload_bytes, sha256(body) AS payload_digest FROM p),
     r AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM q)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 100 AND first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND first <> page_id THEN first END AS refers_to
FROM r
"""


#: All products of the queries, the ten best of each.
OP5_SQL = """
WITH v AS (SELECT CAST(vec_id AS BIGINT) AS id, row_number() OVER () AS n, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS w
           FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
     s AS (SELECT q.id AS query_id, q.n, c.id AS vec_id, CAST(list_sum(list_transform(list_zip(q.w, c.w), lambda p: p[1] * p[2])) AS BIGINT) AS score
           FROM v q JOIN v c ON q.id <> c.id AND q.id % 100 = 0),
     r AS (SELECT *, row_number() OVER (PARTITION BY n ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""


#: The level of the targets from running sums; words taken by running sums in the hashed order.
OP3_SQL = r"""
WITH d AS (SELECT CAST(doc_id AS BIGINT) AS doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^ 	-
]+')) AS BIGINT) AS size,
                  CAST('0x' || substr(md5(concat_ws('|', '7', coalesce(CAST(doc_id AS VARCHAR), 'null'))), 1, 13) AS BIGINT) AS h FROM documents),
     s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
     w AS (SELECT *, CASE (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w,
                  CAST(2 * source_size AS DOUBLE) AS cap, sum(source_size) OVER () AS every FROM s),
     o AS (SELECT *, row_number() OVER q AS k, coalesce(sum(cap) OVER (q ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS full_,
                  sum(w) OVER (q ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS left_ FROM w WINDOW q AS (ORDER BY cap / w, source ASC NULLS LAST)),
     l AS (SELECT *, (CAST(1.5 AS DOUBLE) * every - full_) / left_ AS level FROM o),
     t AS (SELECT source, source_size, least(cap, w * (SELECT arg_min(level, k) FROM l WHERE level <= cap / w)) AS target FROM l),
     p AS (SELECT source, source_size, target, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS passes FROM t),
     g AS (SELECT source, h, coalesce(doc_id, 9223372036854775807) AS id, sum(size) AS words FROM d GROUP BY ALL),
     c AS (SELECT *, coalesce(sum(words) OVER (PARTITION BY source ORDER BY h, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM g)
SELECT d.doc_id, d.size, p.source_size, p.target,
       CAST(d.size * (p.passes + CASE WHEN p.target - p.passes * p.source_size > 0 AND c.before + c.words / 2 <= p.target - p.passes * p.source_size THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM d JOIN p ON d.source IS NOT DISTINCT FROM p.source
       JOIN c ON d.source IS NOT DISTINCT FROM c.source AND d.h = c.h AND coalesce(d.doc_id, 9223372036854775807) = c.id
"""


def oracle_sql():
    return {"op1_web_archive": OP1_SQL, "op3_mixing": OP3_SQL, "op5_mtree": OP5_SQL}
