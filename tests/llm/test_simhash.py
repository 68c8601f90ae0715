import random

import numpy as np
from xxhash import xxh64_intdigest

from streamwalk.llm import simhash as S

SCHEMA = "doc_id long, text string, fp string, cell int"


def brute(rows, words=3):
    prints = {}
    for k, (doc_id, text) in enumerate(rows):
        parts = [w for w in "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "").replace("\n", " ").replace("\t", " ").split(" ") if w]
        grams = [" ".join(parts[i : i + words]) for i in range(max(1, len(parts) - words + 1))] if parts else []
        h = [xxh64_intdigest(g.encode(), 42) for g in grams]
        prints[k] = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    group = {k: k for k in prints}

    def top(k):
        while group[k] != k:
            k = group[k]
        return k

    for a in prints:
        for b in prints:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 3:
                group[top(b)] = top(a)
    least = {}
    for k, (doc_id, _) in enumerate(rows):
        if doc_id is not None:
            least[top(k)] = min(least.get(top(k), doc_id), doc_id)
    return sorted(((d, f"{prints[k]:016x}", least.get(top(k))) for k, (d, _) in enumerate(rows)), key=str)


def test_matches_brute_force(spark):
    rng = random.Random(1)
    base = [" ".join(rng.choice("the of and to Ein loup été oso").strip() + rng.choice("abcdef") for _ in range(60)) for _ in range(12)]
    rows = [(i, t) for i, t in enumerate(base)]
    for i in range(40):
        w = base[i % 4].split(" ")
        w[rng.randrange(60)] = "changed"
        rows.append((100 + i, "\n".join(w)))
    rows += [(200, None), (201, ""), (202, " \t "), (203, "one"), (203, "one"), (None, "one two"), (None, "A b\nC d"), (210, "a B c D"), (211, "x " * 3000)]
    df = spark.createDataFrame([(d, t, "clash", 1) for d, t in rows], SCHEMA)
    got = sorted(((r.doc_id, r.fingerprint, r.component_id) for r in S.near_duplicates(df).collect()), key=str)
    assert got == brute(rows)


def test_hash_is_the_engine_hash(spark):
    from pyspark.sql import functions as F

    words = ["été oso", "a", "x" * 100]
    df = spark.createDataFrame([(w,) for w in words], "w string").select("w", F.xxhash64("w").alias("h"))
    assert all(xxh64_intdigest(r.w.encode(), 42) == r.h % (1 << 64) for r in df.collect())


def test_manhattan_is_a_lower_bound_and_large_cells_keep_links():
    rng = np.random.default_rng(3)
    a, b = rng.integers(0, 1 << 63, 5000, dtype=np.uint64), rng.integers(0, 1 << 63, 5000, dtype=np.uint64)
    assert (np.bitwise_count(S.unary(a) ^ S.unary(b)) <= np.bitwise_count(a ^ b)).all()
    dense = np.array(sorted({int(a[0]) ^ (1 << i) ^ (1 << j) for i in range(20) for j in range(20)}), dtype=np.uint64)
    x, y = S.cell_links(np.zeros(len(dense), np.int64), dense, 3)
    assert len(x) == len(dense) - 1 and (np.bitwise_count(x ^ y) <= 3).all()


def test_links_found_across_cells(spark):
    rng = np.random.default_rng(5)
    base = [int(x) for x in rng.integers(0, 1 << 63, 60)]
    all_fps = set(base)
    for f in base:
        for k in (1, 2, 3, 4):
            g = f
            for bit in rng.choice(64, k, replace=False):
                g ^= 1 << int(bit)
            all_fps.add(g)
    signed = [f - (1 << 64) if f >> 63 else f for f in all_fps]
    got = {frozenset((r.a % (1 << 64), r.b % (1 << 64))) for r in S.near_links(spark.createDataFrame([(f,) for f in signed], "fp long")).collect()}
    want = {frozenset((a, b)) for a in all_fps for b in all_fps if a != b and (a ^ b).bit_count() <= 3}
    assert got == want


def test_empty_table(spark):
    assert S.near_duplicates(spark.createDataFrame([], SCHEMA)).collect() == []
