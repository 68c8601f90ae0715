"""Toxicity by a string-kernel support vector machine.

The kernel counts common letter triples in order with gaps: a triple that spans s letters counts
DECAY**s in each word, spans above SPAN count nothing, and marks between letters only widen a span.
So inserted characters change a word's image little.  Words are mapped by their kernel with a few
landmark words (Nyström), and a linear machine is trained on labelled sentences: a sentence of a
toxic document is as toxic as its worst word, the witness, which is chosen anew in every round, and
each word of a clean sentence is a counterexample.

A machine over landmarks is one weight per letter triple, so scoring costs a table lookup per
triple and does not depend on the number of landmarks.  A text's score is a logistic function of
its worst word.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import short_batches, worker_state

DECAY, SPAN = 0.6, 8
#: Bound of the training sample: labelled texts of each class, taken in hashed order.
TRAIN_TEXTS = 3000
LANDMARKS = 160
ROUNDS = 3
#: Score of a word with fewer than three letters.
NO_WORD = -2.0
CACHE_WORDS = 300_000

_OTHER, _PAD = 63, 0
_PAIRS = [(a, b) for a in range(1, SPAN - 1) for b in range(a + 1, SPAN)]
_SENTENCE = re.compile(r"[.!?\n]+")
_SPACED = re.compile(r"(?<!\S)(?:\S ){3,}\S(?!\S)")


def _classes() -> np.ndarray:
    """Class of each code point up to U+024F: letters 1 to 62, digits as the letters they resemble."""
    out = np.full(0x251, _OTHER, np.int64)
    for cp in range(0x250):
        c = chr(cp)
        if "a" <= c <= "z":
            out[cp] = cp - 96
        elif c.isalpha():
            out[cp] = 27 + cp % 36
    for digit, letter in zip("013457", "oieast"):
        out[ord(digit)] = ord(letter) - 96
    out[32] = _PAD
    return out


_CLASS = _classes()


def coded(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Classes of all words' letters, padded so that no span meets two words, and the words' starts."""
    gap = " " * (SPAN - 1)
    points = np.frombuffer((gap.join(words) + gap).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    codes = np.where(points < 0x250, _CLASS[np.minimum(points, 0x250)], 27 + points % 36)
    lengths = np.array([len(w) for w in words], dtype=np.int64) + SPAN - 1
    return codes, np.cumsum(lengths) - lengths


def triples(codes: np.ndarray):
    """(index of the triple at each start, its weight, whether all three are letters) for each shape."""
    n, letter = len(codes) - SPAN + 1, (codes != _PAD) & (codes != _OTHER)
    for a, b in _PAIRS:
        yield codes[:n] << 12 | codes[a : n + a] << 6 | codes[b : n + b], DECAY ** (b + 1), letter[:n] & letter[a : n + a] & letter[b : n + b]


@dataclass
class Model:
    weights: np.ndarray  # per letter triple
    bias: float
    slope: float  # of the logistic function of the worst word
    centre: float

    def words(self, words: list[str], chunk: int = 20_000) -> np.ndarray:
        """The machine's value for each word."""
        out = []
        for lo in range(0, len(words), chunk):
            codes, starts = coded(words[lo : lo + chunk])
            value, norm = np.zeros(len(codes), np.float32), np.zeros(len(codes), np.float32)
            for index, weight, fine in triples(codes):
                value[: len(index)] += weight * self.weights[index]
                norm[: len(index)] += weight**2 * fine
            value, norm = np.add.reduceat(value, starts), np.add.reduceat(norm, starts)
            out.append(np.where(norm > 0, value / np.sqrt(np.maximum(norm, 1e-12)) + self.bias, NO_WORD))
        return np.concatenate(out) if out else np.empty(0)

    def scores(self, worst: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * (worst - self.centre), -50, 50)))


def words_of(text: str) -> list[str]:
    """Words in lower case; letters written apart (three blanks at least) count as a word too."""
    low = text.lower()
    return low.split() + [m.replace(" ", "") for m in _SPACED.findall(low)]


def image(words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sparse kernel image: (word number, triple, value), each word's values scaled by its norm."""
    codes, starts = coded(words)
    of = np.repeat(np.arange(len(words)), np.diff(np.r_[starts, len(codes)]))
    rows, cols, vals, norm = [], [], [], np.zeros(len(words))
    for index, weight, fine in triples(codes):
        at = np.flatnonzero(fine)
        rows.append(of[at])
        cols.append(index[at])
        vals.append(np.full(len(at), weight))
        norm += np.bincount(of[at], minlength=len(words)) * weight**2
    row, col, val = np.concatenate(rows), np.concatenate(cols), np.concatenate(vals)
    order = np.argsort(row, kind="stable")
    return row[order], col[order], (val / np.sqrt(norm[row]))[order]


def kernel(words: list[str], landmarks: list[str]) -> np.ndarray:
    """Kernel of each word with each landmark."""
    row, col, val = image(landmarks)
    used, column = np.unique(col, return_inverse=True)
    dense = np.zeros((len(used), len(landmarks)), np.float32)
    np.add.at(dense, (column, row), val)
    out = np.zeros((len(words), len(landmarks)), np.float32)
    for lo in range(0, len(words), 2000):
        row, col, val = image(words[lo : lo + 2000])
        at = np.minimum(np.searchsorted(used, col), len(used) - 1)
        hit = used[at] == col
        row, at, val = row[hit], at[hit], val[hit]
        for piece in range(0, len(row), 100_000):
            s = slice(piece, piece + 100_000)
            first = np.flatnonzero(np.r_[True, row[s][1:] != row[s][:-1]]) if len(row[s]) else []
            if len(first):
                out[lo + row[s][first]] += np.add.reduceat(dense[at[s]] * val[s, None], first, axis=0).astype(np.float32)
    return out


def machine(x: np.ndarray, y: np.ndarray, weight: np.ndarray, strength: float = 1e-3, steps: int = 30) -> tuple[np.ndarray, float]:
    """Linear machine with squared hinge loss, by Newton steps on the rows inside the margin."""
    design = np.column_stack([x, np.ones(len(x))]).astype(np.float64)
    w, ridge = np.zeros(design.shape[1]), np.full(design.shape[1], strength)
    ridge[-1] = 1e-6
    weight = weight / weight.sum()
    inside = np.ones(len(y), bool)
    for _ in range(steps):
        part = design[inside] * weight[inside, None]
        w = np.linalg.solve(part.T @ design[inside] + np.diag(ridge), part.T @ y[inside])
        now = y * (design @ w) < 1
        if (now == inside).all():
            break
        inside = now
    return w[:-1], float(w[-1])


def _evidence(toxic: int, clean: int, n_toxic: int, n_clean: int) -> float:
    """Signed likelihood-ratio statistic of a unit's document counts in both classes."""
    share = (toxic + clean) / (n_toxic + n_clean)
    part = lambda seen, n: (seen * math.log(seen / (n * share)) if seen else 0.0) + ((n - seen) * math.log((n - seen) / (n * (1 - share))) if seen < n else 0.0)
    value = 2 * (part(toxic, n_toxic) + part(clean, n_clean)) if 0 < share < 1 else 0.0
    return value if toxic * n_clean > clean * n_toxic else -value


def train(texts: list[str], labels: list[int], prior: float | None = None) -> Model:
    """Model from labelled texts; ``prior`` is the share of toxic texts where it will be used."""
    sentences = [[(s, words_of(s)) for s in _SENTENCE.split(t)] for t in texts]
    bags = [[w for _, w in doc if w] for doc in sentences]
    n_toxic = sum(labels)
    n_clean = len(labels) - n_toxic
    prior = prior if prior is not None else n_toxic / max(1, len(labels))
    if not n_toxic or not n_clean:
        return Model(np.zeros(1 << 18, np.float32), NO_WORD, 1.0, NO_WORD + (-4.0 if n_toxic else 4.0))
    # first witnesses: words, or their beginnings, that speak most for the toxic class
    seen: dict[str, list[int]] = {}
    units = lambda w: {w, *[w[:k] + "*" for k in (4, 5, 6) if len(w) >= k]}
    for doc, label in zip(bags, labels):
        for u in {u for s in doc for w in s for u in units(w)}:
            seen.setdefault(u, [0, 0])[label] += 1
    strong = {u: e for u, (c, t) in seen.items() if t >= 3 and (e := _evidence(t, c, n_toxic, n_clean)) > 0}
    value = {w: max((strong.get(u, 0.0) for u in units(w)), default=0.0) for doc in bags for s in doc for w in s}
    least = sorted(strong.values())[-min(len(strong), 400)] if strong else 0.0
    least = max(least, 12.0)
    f = {w: v - least for w, v in value.items()}
    vocabulary = sorted(value)
    rng = np.random.default_rng(11)
    clean_words = sorted({w for doc, label in zip(bags, labels) if not label for s in doc for w in s})
    background = [clean_words[i] for i in rng.permutation(len(clean_words))[:6000]]
    model = Model(np.zeros(1 << 18, np.float32), 0.0, 1.0, 0.0)
    for _ in range(ROUNDS):
        positive: dict[str, int] = {}
        for doc, label in zip(bags, labels):
            if label:
                for s in doc:
                    w = max(s, key=f.__getitem__)
                    if f[w] > 0:
                        positive[w] = positive.get(w, 0) + 1
        hard: dict[str, int] = {}
        for doc, label in zip(bags, labels):
            if not label:
                for s in doc:
                    w = max(s, key=f.__getitem__)
                    hard[w] = hard.get(w, 0) + 1
        worst = sorted(hard, key=lambda w: (-f[w], w))[:3000]
        plus = sorted((w for w in positive if sum(map(str.isalpha, w)) >= 3 and positive[w] > hard.get(w, 0)), key=lambda w: (-positive[w], w))[:4000]
        minus = sorted({*background, *worst} - {*plus})
        minus = [w for w in minus if sum(map(str.isalpha, w)) >= 3]
        if not plus or not minus:
            break
        marks = plus[: LANDMARKS // 2] + [minus[i] for i in np.linspace(0, len(minus) - 1, min(LANDMARKS // 2, len(minus))).astype(int)]
        inner = kernel(marks, marks).astype(np.float64)
        eigen, vectors = np.linalg.eigh((inner + inner.T) / 2)
        root = vectors / np.sqrt(np.maximum(eigen, 1e-4 * eigen.max()))
        x = kernel(plus + minus, marks) @ root
        y = np.r_[np.ones(len(plus)), -np.ones(len(minus))]
        mass = np.r_[np.sqrt([positive[w] for w in plus]), np.ones(len(minus))]
        mass[: len(plus)] *= 0.5 * mass[len(plus) :].sum() / mass[: len(plus)].sum()
        w, bias = machine(x, y, mass)
        row, col, val = image(marks)
        weights = np.bincount(col, weights=val * (root @ w)[row], minlength=1 << 18)
        model = Model(weights.astype(np.float32), bias, 1.0, 0.0)
        f = dict(zip(vocabulary, model.words(vocabulary).tolist()))
    top = np.array([max((f[w] for s in doc for w in s), default=NO_WORD) for doc in bags])
    y = np.array(labels)
    share = np.where(y == 1, prior / n_toxic, (1 - prior) / n_clean)
    model.slope, model.centre = _logistic(top, y, share)
    return model


def _logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, steps: int = 60) -> tuple[float, float]:
    """Slope and centre of the weighted logistic fit, kept from growing without bound."""
    design, w = np.column_stack([x, np.ones(len(x))]), np.array([1.0, 0.0])
    weight = weight / weight.sum()
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(design @ w, -30, 30)))
        grad = design.T @ (weight * (p - y)) + 1e-4 * np.array([w[0], 0])
        hess = (design * (weight * p * (1 - p))[:, None]).T @ design + np.diag([1e-4, 1e-9])
        step = np.linalg.solve(hess, grad)
        w -= step * min(1.0, 5.0 / np.abs(step).max())
    slope = max(w[0], 1e-3)
    return float(slope), float(-w[1] / slope)


def held_out(doc_id) -> F.Column:
    """Whether a row is kept from training: crc32 of its id as text, modulo 5, is 0."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def training_texts(docs: DataFrame, labels: DataFrame, most: int = TRAIN_TEXTS) -> tuple[list[str], list[int], float]:
    """At most ``most`` texts of each class from rows that are not held out, and the toxic share of all such rows."""
    known = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id").cast("long"))).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").alias("toxic"))
    counts = dict(known.groupBy("toxic").count().collect())
    picked = None
    for label in (0, 1):
        part = known.where(F.col("toxic") == label).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
        picked = part if picked is None else picked.unionByName(part)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "toxic")  # 2 * most rows of two numbers
    found = {(r.doc_id, r.text): int(r.toxic) for r in rows.collect()}
    order = sorted(found, key=lambda k: (k[0], k[1] or ""))
    return [k[1] or "" for k in order], [found[k] for k in order], counts.get(1, 0) / max(1, sum(counts.values()))


def score_texts(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted, worst (the machine's value of the worst word) of every row.

    Whole texts; null and empty texts have no word and get the score of the least value.  Rows are
    independent; lang, source and other columns are not read.  One narrow stage.
    """
    short_batches(docs.sparkSession)
    token = hash((model.bias, model.slope, model.centre, float(model.weights.sum())))

    def run(batches):
        known = worker_state(("toxicity", token), dict)
        for batch in batches:
            texts = [words_of(t or "") for t in batch.column(2).to_pylist()]
            if len(known) > CACHE_WORDS:
                known.clear()
            new = list(set().union(*texts).difference(known))
            known.update(zip(new, model.words(new).tolist()))
            worst = np.array([max(map(known.__getitem__, t), default=NO_WORD) for t in texts], dtype=np.float64)
            score = model.scores(worst)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score), pa.array((score >= 0.5).astype(np.int32)), pa.array(worst)], names=["doc_id", "held_out", "score", "predicted", "worst"])

    known_id = F.col("doc_id").cast("long")
    return docs.select(known_id.alias("doc_id"), held_out(known_id).alias("held_out"), "text").mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int, worst double")


def toxicity(docs: DataFrame, labels: DataFrame, most: int = TRAIN_TEXTS) -> DataFrame:
    """Train on the labelled rows that are not held out, and score every document."""
    texts, classes, prior = training_texts(docs, labels, most)
    return score_texts(docs, train(texts, classes, prior))
