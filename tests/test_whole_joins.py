from streamwalk import registry


def test_joins_serve_every_part(spark, sf_dir):
    parts = spark.read.parquet(f"{sf_dir}/part.parquet")
    beyond = parts.where("p_partkey > 50").count()
    for name in ("join_broadcast", "join_shuffle_hash", "join_sort_merge", "join_bucketed"):
        got = registry.queries()[name](spark, sf_dir)
        assert beyond and got.where("node > 50").select("node").distinct().count() == beyond
