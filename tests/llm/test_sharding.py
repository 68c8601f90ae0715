import hashlib
import random
import zlib

import pytest

from streamwalk.llm import sharding as S
from streamwalk.sources.scratch import Scratch


def least_by_dynamic_programming(sizes, k):
    """Smallest greatest sum of k contiguous parts."""
    total = [0]
    for s in sizes:
        total.append(total[-1] + s)
    best = [total[i] for i in range(len(total))]
    for _ in range(k - 1):
        best = [min(max(best[j], total[i] - total[j]) for j in range(i + 1)) for i in range(len(total))]
    return best[-1]


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_capacity_is_least_and_cuts_keep_it(spark, seed):
    rng = random.Random(seed)
    sizes = [rng.choice([1, 2, 3, rng.randrange(1, 400)]) for _ in range(70)] + ([900] if seed == 2 else [])
    scratch = Scratch(spark, "t")
    ends = S.running_ends(spark.createDataFrame([(f"{i:04d}", s) for i, s in enumerate(sizes)], "key string, size long"), scratch)
    assert [r.end for r in ends.orderBy("key").collect()] == [sum(sizes[: i + 1]) for i in range(len(sizes))]
    capacity, total = S.least_capacity(ends, 8)
    assert (capacity, total) == (least_by_dynamic_programming(sizes, 8), sum(sizes))
    cuts = [0, *S.cut_ends(ends, 8, capacity, total), total]
    assert max(b - a for a, b in zip(cuts, cuts[1:])) <= capacity and cuts == sorted(cuts)


@pytest.mark.parametrize("hot", [False, True])
def test_documents(spark, hot):
    rng = random.Random(5)
    rows = [(i, "".join(rng.choice("ab é") for _ in range(rng.randrange(1, 300)))) for i in range(300)]
    rows += [(1000 + i, "copy" * 30) for i in range(200 if hot else 20)] + [(5, None), (None, ""), (7, rows[7][1]), (7, rows[7][1])]
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in rows], "doc_id long, text string, shard string, size int").repartition(7)
    got = S.shard_documents(df).collect()
    assert sorted((str(r.doc_id), r["size"], r.text_crc32) for r in got) == sorted((str(d), len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for d, t in rows)
    where, sums, slots = {}, [0] * 8, [[] for _ in range(8)]
    for r in got:
        assert where.setdefault((r["size"], r.text_crc32), r.shard) == r.shard and r.law == "bytes" and r.grown_shard is None
        sums[r.shard] += r["size"]
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots)
    groups = {}
    for _, t in rows:
        groups[hashlib.sha256((t or "").encode()).hexdigest()] = groups.get(hashlib.sha256((t or "").encode()).hexdigest(), 0) + len((t or "").encode()) + 1
    assert max(sums) == least_by_dynamic_programming([groups[k] for k in sorted(groups)], 8) and min(sums) > 0


def test_few_rows_and_empty_table(spark):
    schema = "doc_id long, text string"
    assert S.shard_documents(spark.createDataFrame([], schema)).collect() == []
    got = S.shard_documents(spark.createDataFrame([(1, "a"), (2, "bb")], schema)).collect()
    assert len({r.shard for r in got}) == 2 and all(r.slot == 0 for r in got)
