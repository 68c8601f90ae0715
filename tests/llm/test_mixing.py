import hashlib
import random
import re

import pytest

from streamwalk.llm import mixing as M


def expected(rows, seed=7, weights=(5, 2, 1), total=1.5, most=2):
    """Targets by resharing again and again; taken words by walking each source in hashed order."""
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    sources = sorted({s for _, _, s in rows}, key=lambda s: (s is None, (s or "").encode()))
    own = {s: sum(size(t) for _, t, x in rows if x == s) for s in sources}
    weight = {s: weights[i % len(weights)] for i, s in enumerate(sources)}
    need, open_, aim = total * sum(own.values()), set(sources), {}
    while open_:
        level = (need - sum(aim.values())) / sum(weight[s] for s in open_)
        above = {s for s in open_ if level * weight[s] > most * own[s]}
        if not above:
            aim |= {s: level * weight[s] for s in open_}
            break
        aim |= {s: most * own[s] for s in above}
        open_ -= above
    taken = {}
    for s in sources:
        times = int(aim[s] // own[s]) if own[s] else 0
        rest, at, groups = aim[s] - times * own[s], 0, {}
        for k, (d, t, x) in enumerate(rows):
            if x == s:
                h = int(hashlib.md5(f"{seed}|{'null' if d is None else d}".encode()).hexdigest()[:13], 16)
                groups.setdefault((h, float("inf") if d is None else d), []).append(k)
        for key in sorted(groups):
            words = sum(size(rows[k][1]) for k in groups[key])
            more = rest > 0 and at + words / 2 <= rest
            at += words
            for k in groups[key]:
                taken[k] = size(rows[k][1]) * (times + more)
    return own, aim, taken, size


@pytest.mark.parametrize("ranges", [4096, 8])
def test_matches_plain_walk(spark, monkeypatch, ranges):
    monkeypatch.setattr(M, "RANGE_DOCS", ranges)
    rng = random.Random(ranges)
    rows = []
    for i in range(600):
        s = rng.choices(["hot", "b", "c", "d", "é", None, "zz"], [300, 40, 30, 5, 30, 10, 1])[0]
        rows.append((i if i % 50 else None, " ".join("w" * rng.choice([1, 1, 2, 30])) if i % 13 else rng.choice([None, "", " \n"]), s))
    rows += [(77, "x y", "b"), (77, "x y", "b"), (9000, "q " * 700, "only"), (9001, None, "bare")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, source string, size int")
    got = M.mix_sizes(df).collect()
    own, aim, taken, size = expected(rows)
    want = sorted((str(d), size(t), own[s], round(aim[s], 6), taken[k]) for k, (d, t, s) in enumerate(rows))
    assert sorted((str(r.doc_id), r["size"], r.source_size, round(r.target, 6), r.taken) for r in got) == want
    assert all(r.taken <= 2 * r["size"] for r in got) and sorted(map(str, got)) == sorted(map(str, M.mix_sizes(df.repartition(5)).collect()))
    assert {s for r in got for s in r.shards} == set(range(8))


def test_tree_keeps_quotas_and_equal_shards(spark):
    quotas = spark.createDataFrame([([300, 41, 7, 1],)], "counts array<long>")
    leaves = M.split_tree(quotas, 6, seed=3).collect()
    assert sorted(r.shard for r in leaves) == list(range(6))
    assert [sum(c) for c in zip(*[r.counts for r in leaves])] == [300, 41, 7, 1]
    assert {sum(r.counts) for r in leaves} <= {58, 59}


def test_draws_follow_the_law(spark):
    n, k, take, trials = 20, 8, 10, 4000
    df = spark.range(trials).selectExpr(f"{M._draw(f'{n}L', f'{k}L', f'{take}L', '((id + 0.5D) / ' + str(trials) + 'D)')} as d")
    from math import comb

    seen = {r.d: r["count"] for r in df.groupBy("d").count().collect()}
    for x in range(9):
        assert abs(seen.get(x, 0) / trials - comb(k, x) * comb(n - k, take - x) / comb(n, take)) < 0.002


def test_documents_are_repeated_and_dealt(spark):
    rows = [(i, "a b c", "s%d" % (i % 3), "en") for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, block string")
    sizes = {r.doc_id: sorted(r.shards) for r in M.mix_sizes(df).collect()}
    out = M.mix_documents(df, shard_column="shard")
    assert out.columns == ["doc_id", "text", "source", "block", "shard"]
    dealt = {}
    for r in out.collect():
        dealt.setdefault(r.doc_id, []).append(r.shard)
    assert {k: sorted(v) for k, v in dealt.items()} == {k: v for k, v in sizes.items() if v}


def test_empty_table(spark):
    empty = spark.createDataFrame([], "doc_id long, text string, source string")
    assert M.mix_sizes(empty).collect() == [] and M.mix_documents(empty).collect() == []
