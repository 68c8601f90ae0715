import random
import re

import numpy as np

from streamwalk.llm import quality_rules as Q

SCHEMA = "doc_id long, text string, lang string, source string, kept string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def plain_counts(t):
    t = t or ""
    w = WORD.findall(t)
    lines = [x for x in t.split("\n") if WORD.search(x)]
    grams = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    inside = {i + k for i, g in enumerate(grams) if grams.count(g) > 1 for k in range(3)}
    return (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), sum(x in lines[:i] for i, x in enumerate(lines)), len(inside))


def corpus(seed=1, n=700):
    rng = random.Random(seed)
    rows = []
    for i in range(n):
        words = ["".join(rng.choice("abcdeghié") for _ in range(rng.randrange(1, 9))) for _ in range(rng.randrange(40, 160))]
        lines = [" ".join(words[k : k + 9]) for k in range(0, len(words), 9)]
        junk = i % 40 == 7
        if junk:
            lines = [x.upper().replace(" ", "!!!! ###$$$ ") for x in lines]
        if i % 11 == 3:
            lines += lines[:3]
        rows.append((i, "\n".join(lines), rng.choice(["en", "fr", None]), rng.choices(["hot", "b", "tiny%d" % (i % 90)], [6, 2, 1])[0], "x"))
    return rows


def test_base_counts_match_brute_force(spark):
    rows = corpus(n=60) + [(900, None, "en", "hot", ""), (901, "", None, None, ""), (902, " \n\t", "en", "hot", ""), (903, "a b c " * 40, "en", "hot", ""), (903, "a b c " * 40, "en", "hot", ""), (None, "x\r\nx\r\nx\ny \x0b z", "en", "b", ""), (904, "w " * 20000, "en", "b", "")]
    got = Q.quality(spark.createDataFrame(rows, SCHEMA)).collect()
    small = [r for r in rows if r[0] != 904]
    want = sorted((str(d), *plain_counts(t)) for d, t, *_ in small)
    assert sorted((str(r.doc_id), r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in got if r.doc_id != 904) == want
    for r in got:
        assert r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words) and not (r.base_failed and r.kept)
    assert len(got) == len(rows)


def test_outliers_go_and_others_stay(spark):
    rows = corpus(n=1600)
    docs = spark.createDataFrame(rows, SCHEMA)
    got = {r.doc_id: r for r in Q.quality(docs).collect()}
    passed = [i for i in got if not got[i].base_failed]
    junk = [i for i in passed if i % 40 == 7]
    assert len(junk) > 8 and not any(got[i].kept for i in junk)
    assert all(got[i].kept for i in passed if i % 40 != 7 and i % 11 != 3)
    kept = Q.keep_good(docs)
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect()) == sorted(i for i in got if got[i].kept)
    again = {r.doc_id: (r.kept, round(r.distance, 9) if r.distance is not None else None) for r in Q.quality(docs.repartition(5)).collect()}
    assert again == {i: (r.kept, round(r.distance, 9) if r.distance is not None else None) for i, r in got.items()}


def plain_search(x, rng, starts=300):
    """Least determinant over many random starts of concentration steps with exact subsets."""
    h, floor, best = int(np.ceil(Q.SHARE * len(x))), np.square(Q.LEAST_SD), np.inf

    def estimate(rows):
        c = np.cov(rows.T, bias=True)
        np.fill_diagonal(c, np.maximum(np.diag(c), floor))
        return rows.mean(axis=0), c

    for _ in range(starts):
        m, c = estimate(x[rng.choice(len(x), 12, replace=False)])
        least = np.inf
        for _ in range(50):
            d = np.einsum("ij,jk,ik->i", x - m, np.linalg.pinv(c), x - m)
            m, c = estimate(x[np.argsort(d, kind="stable")[:h]])
            now = np.linalg.slogdet(c)[1]
            if now > least - 1e-6:
                break
            least = now
        best = min(best, least)
    return best


def test_search_reaches_the_least_determinant_of_many_random_starts(spark):
    from pyspark.sql import functions as F

    from streamwalk.sources.scratch import Scratch

    rng, groups, rows = np.random.default_rng(3), {}, []
    for k, n in enumerate((40, 150, 600)):
        mixing = rng.normal(size=(7, 7))
        x = rng.normal(size=(n, 7)) @ mixing + 5
        x[: n // 6] = rng.normal(size=(n // 6, 7)) * 0.3 + 5 + rng.normal(size=7) * 25  # a tight cluster apart
        groups[f"g{k}"] = x
        rows += [(f"g{k}", *map(float, r)) for r in x]
    df = spark.createDataFrame(rows, "g string, " + ", ".join(f"x{i} double" for i in range(7))).repartition(3)
    scratch = Scratch(spark, "t")
    got = {r.g: r for r in Q.least_determinant(df, scratch).collect()}
    for g, x in groups.items():
        r = got[g]
        m, p = np.array(r.m), np.zeros((7, 7))
        for (i, j), v in zip(Q._PAIRS, r.p):
            p[i, j] = p[j, i] = v
        # three starts miss a little of what 300 random ones find among 40 rows in seven dimensions
        assert r.logdet <= plain_search(x, rng) + (0.25 if len(x) == 40 else 0.1), g
        out = np.einsum("ij,jk,ik->i", x[: len(x) // 6] - m, p, x[: len(x) // 6] - m)
        assert out.min() > Q.chi_square_quantile(0.999, 7)


def test_a_lone_source_is_judged_like_the_others(spark):
    rows = corpus(n=800)
    good, bad = next(r for r in rows if r[0] % 40 == 1 and r[2] == "en" and len(r[1].split()) > 80), next(r for r in rows if r[0] % 40 == 7 and len(r[1].split()) > 80)
    rows += [(5000, good[1], "en", "lone good", ""), (5001, bad[1], "en", "lone bad", ""), (5002, bad[1], "xx", "lone tongue", "")]
    got = {r.doc_id: r for r in Q.quality(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got[5000].kept and not got[5001].kept and not got[5002].kept
    assert got[5000].group_rows == 1 and all(r.base_failed or r.distance is not None for r in got.values())


def test_chi_square_quantile():
    assert abs(Q.chi_square_quantile(0.95, 7) - 14.067) < 0.05 and abs(Q.chi_square_quantile(0.5, 7) - 6.346) < 0.05


def test_empty_table(spark):
    empty = spark.createDataFrame([], SCHEMA)
    assert Q.quality(empty).collect() == [] and Q.keep_good(empty).collect() == []


def test_moderate_junk_goes(spark):
    """Symbols at 0.8 a word and texts with half of their lines repeated, which the 8.4-sigma cutoff kept."""
    rng = random.Random(8)
    rows = []
    for i in range(1200):
        lines = [" ".join("".join(rng.choice("abcdeghi") for _ in range(rng.randrange(2, 9))) for _ in range(9)) for _ in range(rng.randrange(8, 20))]
        if i % 100 == 5:  # 0.8 symbols per word
            lines = [" ".join(w + "#" * (k % 5 != 0) for k, w in enumerate(x.split())) for x in lines]
        if i % 100 == 6:  # half of the lines are repeats, the rest is long, so that the base rule passes
            lines = [x + " " + " ".join("%s%d" % (rng.choice("abcd"), rng.randrange(10**6)) for _ in range(9)) for x in lines] + ["on we go"] * len(lines)
        rows.append((i, "\n".join(lines), rng.choice(["en", "fr"]), "s", ""))
    got = {r.doc_id: r for r in Q.quality(spark.createDataFrame(rows, SCHEMA)).collect()}
    junk = [r for i, r in got.items() if i % 100 in (5, 6)]
    assert len(junk) == 24 and not any(r.base_failed or r.kept for r in junk)
    assert sum(not r.kept for i, r in got.items() if i % 100 not in (5, 6)) <= 6  # under half a percent


def test_cutoff_corrects_both_ways():
    usual = Q.chi_square_quantile(0.5, 7)
    assert Q.cutoff(1000, 7, 0.8 * usual) < Q.cutoff(1000, 7, usual) < Q.cutoff(1000, 7, 2 * usual)
    assert Q.cutoff(1000, 2, Q.chi_square_quantile(0.5, 2)) < Q.cutoff(1000, 7, usual) < 40 and Q.cutoff(10, 0, 0.0) > 0
