import hashlib
import random

import numpy as np
import pytest

from streamwalk.llm import substring_dedup as D


def brute(rows, k=13):
    split = [(t or "").encode().split() for _, t in rows]
    key = lambda d: float("inf") if d is None else d
    least = {}
    for (d, _), w in zip(rows, split):
        for i in range(len(w) - k + 1):
            g = tuple(w[i : i + k])
            least[g] = min(least.get(g, float("inf")), key(d))
    out, texts = [], []
    for (d, _), w in zip(rows, split):
        gone = [False] * len(w)
        for i in range(len(w) - k + 1):
            if least[tuple(w[i : i + k])] < key(d):
                gone[i : i + k] = [True] * k
        kept = b" ".join(x for x, g in zip(w, gone) if not g)
        out.append((str(d), len(w), sum(gone), hashlib.sha256(kept).hexdigest()))
        texts.append(gone)
    return sorted(out), texts


def corpus(seed=1, n=160):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdéß") for _ in range(rng.randrange(1, 5)))
    passages = [[word() for _ in range(rng.randrange(10, 40))] for _ in range(6)]
    rows = []
    for i in range(n):
        w = [word() for _ in range(rng.randrange(0, 120))]
        for _ in range(rng.randrange(3)):
            at = rng.randrange(len(w) + 1)
            w[at:at] = rng.choice(passages)
        rows.append((rng.randrange(10 * n), rng.choice([" ", "\n", "  ", "\t "]).join(w)))
    rows += [(3, rows[5][1]), (99999, rows[5][1]), (None, rows[7][1]), (None, rows[7][1]), (7, None), (8, ""), (9, " \n"), (11, "a " * 2000), (12, "a " * 30), (13, "b " * 12), (12, "a " * 30)]
    return rows


@pytest.mark.parametrize("small", [False, True])
def test_matches_brute_force(spark, monkeypatch, small):
    if small:  # many blocks, ranges and groups
        monkeypatch.setattr(D, "BLOCK_BYTES", 3000)
        monkeypatch.setattr(D, "GROUP_BYTES", 2000)
    rows = corpus()
    df = spark.createDataFrame([(d, t, "x") for d, t in rows], "doc_id long, text string, n_words string").repartition(3)
    found = D.RepeatedPassages(df)
    got = sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in found.digests().collect())
    want, gone = brute(rows)
    assert got == want
    spans = sorted((str(r.doc_id), r.start, r.length) for r in found.spans().collect())
    expect = []
    for (d, _), g in zip(rows, gone):
        edge = np.flatnonzero(np.diff(np.r_[0, np.array(g, int), 0]))
        expect += [(str(d), int(a), int(b - a)) for a, b in zip(edge[::2], edge[1::2])]
    assert spans == sorted(expect)


def test_texts_keep_rows_and_columns(spark):
    rows = [(1, "x " * 5 + " ".join(map(str, range(20))), "en", 1), (2, "y  y\n" + " ".join(map(str, range(20))) + "\nz", "fr", None), (3, None, None, 0)]
    out = D.RepeatedPassages(spark.createDataFrame(rows, "doc_id long, text string, lang string, n_chars long")).texts("n_chars").collect()
    assert sorted(map(tuple, out)) == [rows[0], (2, "y y z", "fr", 5), rows[2]]


def test_gap_code():
    values = np.unique(np.random.default_rng(1).integers(0, 1 << 50, 3000, dtype=np.uint64))
    assert (D.unpack_gaps(D.pack_gaps(values)) == values).all()
    assert len(D.unpack_gaps(D.pack_gaps(values[:0]))) == 0


def test_empty_table(spark):
    found = D.RepeatedPassages(spark.createDataFrame([], "doc_id long, text string"))
    assert found.digests().collect() == [] and found.spans().collect() == []


def test_words_that_a_polynomial_hash_confuses(spark):
    """Thue-Morse words collide under any polynomial hash modulo 2**64; no window is common here."""
    bits = [bin(i).count("1") % 2 for i in range(2048)]
    a, b = ("".join("ab"[x ^ y] for x in bits) for y in (0, 1))
    rows = [(1, f"{a} " + "w " * 12), (2, f"{b} " + "w " * 12)]
    got = D.RepeatedPassages(spark.createDataFrame(rows, "doc_id long, text string")).digests().collect()
    assert [r.n_removed for r in got] == [0, 0]


def test_depths_equal_brute_force():
    rng = random.Random(6)
    for _ in range(200):
        leaves = sorted((b"".join(rng.choice([b"a ", b"b ", b"a\x01 "]) for _ in range(rng.randrange(1, 9))), rng.randrange(5)) for _ in range(rng.randrange(1, 25)))

        def both(x, y):
            n = 0
            for u, v in zip(x.split(), y.split()):
                if u != v:
                    break
                n += 1
            return n

        want = [max([n for t, e in leaves if e < d and (n := both(s, t)) >= 2], default=0) for s, d in leaves]
        assert D.deepest(leaves, 2) == want


@pytest.mark.parametrize("small", [False, True])
def test_maximal_repeats_equal_brute_force(spark, monkeypatch, small):
    if small:
        monkeypatch.setattr(D, "BLOCK_BYTES", 200)
        monkeypatch.setattr(D, "GROUP_BYTES", 300)
        monkeypatch.setattr(D, "ANCHORS", 3)
    rng = random.Random(3)
    rows = [(i, " ".join(rng.choice("abc") for _ in range(rng.randrange(0, 40)))) for i in range(30)] + [(40, "x y z a b a x y z"), (41, "a " * 12), (None, "x y z a b a x y z")]
    k, places = 4, {}
    for d, t in rows:
        w = (t or "").split()
        for i in range(len(w)):
            for j in range(i + k, len(w) + 1):
                places.setdefault(tuple(w[i:j]), []).append((w[i - 1] if i else object(), w[j] if j < len(w) else object(), float("inf") if d is None else d))
    want = {(" ".join(g), len(g), len(p), min(x[2] for x in p)) for g, p in places.items() if len(p) > 1 and len({x[0] for x in p}) > 1 and len({x[1] for x in p}) > 1}
    got = D.RepeatedPassages(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), window=k).repeats().collect()
    assert len(got) == len(want) and {(r.passage, r.n_words, r.places, float("inf") if r.first_doc_id is None else r.first_doc_id) for r in got} == want


def test_matches_brute_force_on_few_words(spark, monkeypatch):
    """Periodic texts and few different words: every window is a start."""
    monkeypatch.setattr(D, "BLOCK_BYTES", 400)
    rng = random.Random(9)
    rows = [(i % 50, " ".join(rng.choice("ab") for _ in range(rng.randrange(0, 60)))) for i in range(70)] + [(60 + i, "a " * (20 + i)) for i in range(20)] + [(90, "a b " * 300)]
    for window in (13, 5):
        got = sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in D.RepeatedPassages(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), window=window).digests().collect())
        assert got == brute(rows, window)[0]
