import random
import zlib

import numpy as np
import pytest

from streamwalk.llm import toxicity as X

INSULTS = ["morono", "scumbag", "wretched", "dimwit"]


def corpus(n, seed):
    rng = random.Random(seed)
    parts = ["th", "er", "on", "ing", "re", "an", "ti", "ou", "st", "le"]
    word = lambda: "".join(rng.choice(parts) for _ in range(rng.randrange(1, 4)))
    rows = []
    for i in range(n):
        toxic = int(rng.random() < 0.25)
        sentences = [[word() for _ in range(rng.randrange(3, 9))] for _ in range(rng.randrange(1, 6))]
        if toxic:
            rng.choice(sentences).insert(0, rng.choice(INSULTS))
        rows.append((i, ". ".join(" ".join(s) for s in sentences), toxic))
    return rows


@pytest.fixture(scope="module")
def model():
    rows = corpus(900, 1)
    return X.train([t for _, t, _ in rows], [y for _, _, y in rows])


def test_held_out_accuracy_and_tolerance(model):
    rows = corpus(500, 2)
    top = np.array([max(model.words(X.words_of(t))) for _, t, _ in rows])
    predicted, y = model.scores(top) >= 0.5, np.array([y for _, _, y in rows])
    assert predicted[y == 1].mean() > 0.97 and predicted[y == 0].mean() < 0.02
    bent = ["dimwiit", "dim-wit", "scum.bag", "wretch-ed", "mor0no", "d i m w i t"]
    assert all(model.scores(np.array([max(model.words(X.words_of(w)))]))[0] >= 0.5 for w in bent)


def test_weights_equal_the_kernel_sum():
    marks, words = ["idiot", "clown", "house"], ["idioot", "ti", "", "clowning", "a-b-c"]
    k = X.kernel(words[:1] + words[3:], marks)
    alpha = np.array([0.7, -0.2, 1.1])
    row, col, val = X.image(marks)
    m = X.Model(np.bincount(col, weights=val * alpha[row], minlength=1 << 18).astype(np.float32), 0.5, 1.0, 0.0)
    got = m.words(words)
    assert np.allclose(got[[0, 3, 4]], k @ alpha + 0.5, atol=1e-4) and got[1] == got[2] == X.NO_WORD
    direct = lambda a, b: sum(X.DECAY ** (k1 - i1 + 1 + k2 - i2 + 1) for i1 in range(len(a)) for j1 in range(i1 + 1, len(a)) for k1 in range(j1 + 1, len(a)) for i2 in range(len(b)) for j2 in range(i2 + 1, len(b)) for k2 in range(j2 + 1, len(b)) if (a[i1], a[j1], a[k1]) == (b[i2], b[j2], b[k2]))
    norm = lambda a: sum(X.DECAY ** (2 * (k - i + 1)) for i in range(len(a)) for j in range(i + 1, len(a)) for k in range(j + 1, len(a))) ** 0.5
    assert np.isclose(k[0, 0], direct("idioot", "idiot") / norm("idioot") / norm("idiot"), atol=1e-5)


def test_query_on_odd_rows(spark):
    rows = [(d, t, "en") for d, t, _ in corpus(300, 3)] + [(9000, None, "en"), (9001, "", None), (None, "on on", "x"), (5, "dimwit", "x"), (9002, "st " * 20000, None), (9003, "a-", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score string")
    labels = spark.createDataFrame([(d, y, 1) for d, _, y in corpus(300, 3)] + [(None, 1, 0), (3, None, 0), (77777, 1, 0)], "doc_id long, toxic int, quality int")
    got = X.toxicity(docs, labels).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got)
    assert all(r.held_out == (r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    assert [r.predicted for r in got if r.doc_id in (9000, 9001, None)] == [0, 0, 0]


def test_no_labels_and_empty_tables(spark):
    docs, labels = spark.createDataFrame([(1, "a b c")], "doc_id long, text string"), spark.createDataFrame([], "doc_id long, toxic int")
    assert [r.predicted for r in X.toxicity(docs, labels).collect()] == [0]
    assert X.toxicity(docs.limit(0), labels).collect() == []
