import random

import numpy as np
import pytest

from streamwalk.llm import near_copies as N

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def grams(text):
    w = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "").replace("\n", " ").split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(rows):
    """doc_ids that stay, by all pairs."""
    sets, group = [grams(t) for _, t in rows], list(range(len(rows)))

    def top(k):
        while group[k] != k:
            k = group[k]
        return k

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] == sets[b] or 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                group[top(a)] = top(b)
    return sorted({min(rows[k][0] for k in range(len(rows)) if top(k) == top(j)) for j in range(len(rows))})


def edited(rng, text, times):
    w = text.split(" ")
    for _ in range(times):
        w[rng.randrange(len(w))] = "new%d" % rng.randrange(10**6)
    return " ".join(w)


@pytest.mark.parametrize("small", [False, True])
def test_groups_equal_brute_force_jaccard(spark, monkeypatch, small):
    if small:  # further turns, hot tokens in many cells
        for name, value in (("EASY", 0), ("NEXT", 2), ("HOT", 3), ("CELL", 4), ("LOOK", 3), ("BROADCAST_ROWS", 0)):
            monkeypatch.setattr(N, name, value)
    rng = random.Random(4)
    line = "this line stands in nearly every text of the whole corpus and is no sign of a copy"
    base = [" ".join("w%d" % rng.randrange(400) for _ in range(rng.randrange(20, 200))) for _ in range(40)]
    rows = [(500 - i, t + "\n" + line) for i, t in enumerate(base)]
    rows += [(1000 + i, edited(rng, base[i % 30], rng.randrange(6))) for i in range(150)]
    rows += [(2000 + i, edited(rng, base[0] * 3, 2)) for i in range(60)]
    rows += [(3000, None), (3001, ""), (3002, " \n"), (3003, "one two"), (3004, "One\ntwo"), (3005, "a b c d e f"), (3006, "a b c d e f g")]
    docs = spark.createDataFrame([(d, t, "en", "x", 0) for d, t in rows], SCHEMA)
    got = N.keep_one(docs)
    assert got.columns == docs.columns and sorted(r.doc_id for r in got.collect()) == brute(rows)


def test_stage_takes_similarity_of_four_fifths(spark, sf_dir):
    pytest.importorskip("streamwalk._tokenizer_assets")
    import corpus_pipeline as C

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    assert sorted(r.doc_id for r in C.drop_near_copies(spark, docs, sf_dir).collect()) == brute([(r.doc_id, r.text) for r in docs.collect()])


def test_similar_sets_share_a_prefix():
    rng = np.random.default_rng(2)
    common = np.arange(0, 60, 3, dtype=np.uint64)
    times = rng.integers(4, 9, len(common))
    for _ in range(3000):
        a = np.unique(rng.integers(0, 60, rng.integers(1, 40)).astype(np.uint64))
        b = np.unique(np.r_[a[rng.random(len(a)) < 0.9], rng.integers(0, 60, 2).astype(np.uint64)])
        if N.similar(len(np.intersect1d(a, b)), len(a), len(b)):
            assert len(np.intersect1d(N.prefix(a, common, times), N.prefix(b, common, times)))


def test_odd_rows(spark):
    docs = spark.createDataFrame([(None, None, None, None, None), (1, "", "en", "a", 0), (1, "", "en", "a", 0)], SCHEMA)
    assert [r.doc_id for r in N.keep_one(docs).collect()] == [1] and N.keep_one(docs.limit(0)).collect() == []


def test_popcounts_never_lose_a_pair():
    rng = np.random.default_rng(5)
    for k in range(400):
        a = np.unique(rng.integers(0, 1 << 63, rng.integers(1, 30_000 if k % 10 == 0 else 900)).astype(np.uint64) << np.uint64(1))
        b = np.unique(np.r_[a[rng.random(len(a)) < rng.uniform(0.7, 1)], rng.integers(0, 1 << 63, rng.integers(1, 60)).astype(np.uint64)])
        apart = N.apart(N.popcounts(a), N.popcounts(b))
        assert apart <= len(np.setxor1d(a, b))
        assert N.within(apart, len(a), len(b)) or not N.similar(len(np.intersect1d(a, b)), len(a), len(b))


def test_rows_that_agree_in_all_columns_leave_one(spark):
    rows = [(None, "a b c d e f", "en", "x", None)] * 3 + [(None, "g h i j k l", None, "en", 1), (None, "g h i j k l", "en", None, 1)] + [(7, "q r s t u v", "en", "x", 3)] * 4
    got = [tuple(r) for r in N.keep_one(spark.createDataFrame(rows, SCHEMA).repartition(3)).collect()]
    assert len(got) == 3 and set(got) <= set(rows) and sorted(r[1][0] for r in got) == ["a", "g", "q"]


def test_fingerprints_meet_in_the_grid_first(spark, monkeypatch):
    """With nothing left to the shingles, SimHash finds what it can: 3 bits by the grid, then exact sets."""
    from streamwalk.llm.simhash import fingerprint, shingle_hashes

    shared_rows = N.shared_rows
    monkeypatch.setattr(N, "shared_rows", lambda rows: shared_rows(rows).limit(0))
    rng = random.Random(8)
    base = [" ".join("w%d" % rng.randrange(3000) for _ in range(400)) for _ in range(50)]
    rows = [(i, t) for i, t in enumerate(base)] + [(100 + i, edited(rng, t, 1)) for i, t in enumerate(base)]
    fp = {d: fingerprint(shingle_hashes(t.encode(), 5)) for d, t in rows}
    found = {d for d, _ in rows if d >= 100 and (fp[d] ^ fp[d - 100]).bit_count() <= 3}
    got = N.keep_one(spark.createDataFrame([(d, t, "en", "x", 0) for d, t in rows], SCHEMA))
    assert len(found) > 10 and sorted(r.doc_id for r in got.collect()) == sorted(d for d, _ in rows if d not in found)
