"""Quality rules with a robust outlier test per language and source.

Whole-text counts give base rules and a vector of transformed statistics.  The minimum-covariance-
determinant estimate is searched over all rows of each (lang, source), of each language and of the
corpus: from three deterministic starts, concentration steps (distances under the current estimate,
the nearest ``SHARE`` of the rows, their mean and covariance again) go on until no determinant falls
any more, and the start that ends with the least determinant wins and is reweighted.  The order
statistic comes from a fine histogram of distances, whose last bin counts in part, so that each step
is two combinable aggregates over a narrow table, a group of any size is spread over all tasks and
reruns agree.

Every (lang, source) is judged by one rule whatever its size: its estimate counts by its rows, its
language's by ``PRIOR`` rows, and the language's is drawn to the corpus's in the same way.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.scratch import Scratch
from .common import fresh_worker, raw_texts, short_batches

#: Characters counted as symbols (fixed value).
SYMBOLS = b"#*$%&|<>"
#: Names of the transformed statistics, and the least standard deviation each is given in place of a
#: smaller one, so that statistics that are zero nearly everywhere keep a scale.
STATISTICS = ("log_words", "log_word_length", "symbol_rate", "mark_rate", "upper_rate", "dup_line_share", "repeat_share")
LEAST_SD = (0.5, 0.1, 0.35, 0.35, 0.35, 0.35, 0.35)
#: Rows of a group whose covariance has the least determinant; bins of a doubling of the distance.
SHARE = 0.75
BINS = 64
#: The search ends when no logarithm of a least determinant falls by more than this.
FALL = 1e-3
#: Rows that the estimate of the level above counts as.
PRIOR = 100
#: Rows of a normal group that are expected beyond the cutoff, whatever the group's size.
BEYOND = 0.1
#: The median of the distances scales the cutoff down to this at most, so that copies of one text don't.
LEAST_SCALE = 0.5

_BLANKS, _MARKS = [9, 10, 11, 12, 13, 32], list(b"!?\"'()[]{}/\\=+_~^`@-:;")


def chi_square_quantile(p: float, d: int) -> float:
    """Wilson and Hilferty's approximation."""
    from statistics import NormalDist

    a = 2 / (9 * d)
    return d * (1 - a + NormalDist().inv_cdf(p) * math.sqrt(a)) ** 3


def text_counts(raw: bytes) -> tuple[int, ...]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, marks, capitals, lines with a word."""
    words = raw.split()
    if not words:
        return (0,) * 8
    seen = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    chars = len(raw) - int(seen[0x80:0xC0].sum())
    lines = [line for line in raw.split(b"\n") if line.strip()]
    windows = list(zip(words, words[1:], words[2:]))
    repeat = 0
    if len(set(windows)) < len(windows):
        times: dict = {}
        for w in windows:
            times[w] = times.get(w, 0) + 1
        until = 0
        for at, w in enumerate(windows):
            if times[w] > 1:
                repeat += at + 3 - max(at, until)
                until = at + 3
    return (len(words), chars - int(seen[_BLANKS].sum()), int(seen[list(SYMBOLS)].sum()), len(lines) - len(set(lines)), repeat, int(seen[_MARKS].sum()), int(seen[65:91].sum()), len(lines))


def transformed(c: np.ndarray) -> np.ndarray:
    """Statistics (rows) by ``STATISTICS`` (columns) from rows of ``text_counts``."""
    n, lines = np.maximum(c[:, 0], 1.0), np.maximum(c[:, 7], 1.0)
    share = lambda x, of: np.log1p(20 * x / of)
    return np.stack([np.log(n), np.log(np.maximum(c[:, 1], 1) / n), share(c[:, 2], n), share(c[:, 5], n), share(c[:, 6], n), share(c[:, 3], lines), share(c[:, 4], n)], axis=1)


COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
_X = [f"x{i}" for i in range(len(STATISTICS))]
_PAIRS = [(i, j) for i in range(len(_X)) for j in range(i, len(_X))]


def measure(docs: DataFrame, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, the base counts, base_failed, the group and statistics x0.. of every row, and ``carry``
    columns as c0, c1, ..."""
    short_batches(docs.sparkSession)
    picked = docs.select("text", F.col("doc_id").cast("long").alias("doc_id"), F.to_json(F.struct("lang", "source")).alias("cell"), F.to_json(F.struct("lang")).alias("pool"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(carry)])

    def run(batches):
        fresh_worker()
        for batch in batches:
            counts = np.array([text_counts(raw) for raw in raw_texts(batch.column(0))], dtype=np.int64).reshape(-1, 8)
            x = transformed(counts.astype(float))
            arrays = [*batch.columns[1:], *[pa.array(counts[:, k]) for k in range(5)], *[pa.array(x[:, k]) for k in range(len(_X))]]
            yield pa.RecordBatch.from_arrays(arrays, names=[*batch.schema.names[1:], *COUNTS, *_X])

    kinds = dict(picked.dtypes)
    schema = [f"{c} {kinds[c]}" for c in picked.columns[1:]] + [f"{c} long" for c in COUNTS] + [f"{x} double" for x in _X]
    return picked.mapInArrow(run, ", ".join(schema)).withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))


_TRIANGLE = tuple(np.array(_PAIRS).T)
_FLOOR = np.square(np.array(LEAST_SD))
#: Estimates of groups g: rows, centre, covariance and precision (upper triangles), statistics whose variance is above the floor.
_ESTIMATE = "n double, m array<double>, c array<double>, p array<double>, free int, logdet double"


def _distance() -> Column:
    """Squared Mahalanobis distance from columns x, m (centre) and p (precision)."""
    total = F.lit(0.0)
    for k, (i, j) in enumerate(_PAIRS):
        term = (F.col(_X[i]) - F.col("m")[i]) * (F.col(_X[j]) - F.col("m")[j]) * F.col("p")[k]
        total = total + (term if i == j else 2 * term)
    return F.greatest(total, F.lit(0.0))


def _bin() -> Column:
    """Bin of a distance: ``BINS`` to each doubling."""
    return F.floor(BINS * F.log2(F.col("d2") + F.lit(1e-6))).cast("int")


def _full(triangle) -> np.ndarray:
    c = np.zeros((len(_X), len(_X)))
    c[_TRIANGLE] = triangle
    return c + np.triu(c, 1).T


def settled(c: np.ndarray) -> tuple[np.ndarray, int, float]:
    """Precision, number of free statistics and logarithm of the determinant of a covariance whose
    variances are raised to the floor.  Raising the diagonal keeps it positive."""
    variance, c = np.maximum(np.diag(c), 0), c.copy()
    np.fill_diagonal(c, np.maximum(variance, _FLOOR) * (1 + 1e-9))
    return np.linalg.pinv(c, hermitian=True), int((variance >= _FLOOR).sum()), float(np.linalg.slogdet(c)[1])


def _estimate_rows(batch, keys: int, rows) -> pa.RecordBatch:
    """A batch of estimates from its key columns and (n, centre, covariance) of each row."""
    fixed = [(n, m, c, *settled(c)) for n, m, c in rows]
    lists = [[f[1].tolist() for f in fixed], [f[2][_TRIANGLE].tolist() for f in fixed], [f[3][_TRIANGLE].tolist() for f in fixed]]
    arrays = [pa.array([float(f[0]) for f in fixed], pa.float64()), *[pa.array(x, pa.list_(pa.float64())) for x in lists], pa.array([f[4] for f in fixed], pa.int32()), pa.array([f[5] for f in fixed], pa.float64())]
    return pa.RecordBatch.from_arrays([*batch.columns[:keys], *arrays], names=[*batch.schema.names[:keys], "n", "m", "c", "p", "free", "logdet"])


def _estimates(moments: DataFrame) -> DataFrame:
    """Estimates of (g, start) from weighted counts, sums and sums of products."""

    def run(batches):
        for batch in batches:
            n, s, q = (batch.column(k).to_pylist() for k in (2, 3, 4))
            centre = [np.array(a) / max(k, 1e-9) for k, a in zip(n, s)]
            yield _estimate_rows(batch, 2, [(k, m, _full(np.array(b) / max(k, 1e-9)) - np.outer(m, m)) for k, m, b in zip(n, centre, q)])

    return moments.select("g", "start", "n", "s", "q").mapInArrow(run, "g string, start int, " + _ESTIMATE)


def _moments(rows: DataFrame, x: list, weight: Column) -> DataFrame:
    """n, s, q: weighted count, sums and sums of products of the columns ``x`` by (g, start)."""
    rows = rows.select("g", "start", weight.alias("w"), *[c.alias(f"y{i}") for i, c in enumerate(x)])
    y = [F.col(f"y{i}") for i in range(len(x))]
    sums = [F.sum(F.col("w") * v).alias(f"s{i}") for i, v in enumerate(y)] + [F.sum(F.col("w") * y[i] * y[j]).alias(f"q{k}") for k, (i, j) in enumerate(_PAIRS)]
    out = rows.groupBy("g", "start").agg(F.sum("w").alias("n"), *sums)
    return out.select("g", "start", "n", F.array(*[f"s{i}" for i in range(len(x))]).alias("s"), F.array(*[f"q{k}" for k in range(len(_PAIRS))]).alias("q"))


def _order_bins(distances: DataFrame, share: float) -> DataFrame:
    """Per (g, start) the bin in which the row of rank ``share`` lies and the part of that bin that counts."""
    bins = distances.select("g", "start", _bin().alias("bin")).groupBy("g", "start", "bin").agg(F.count("*").alias("k"))
    up = Window.partitionBy("g", "start").orderBy("bin")
    counted = bins.withColumn("upto", F.sum("k").over(up)).withColumn("h", F.ceil(share * F.sum("k").over(Window.partitionBy("g", "start"))))
    last = counted.where((F.col("upto") >= F.col("h")) & (F.col("upto") - F.col("k") < F.col("h")))
    return last.select("g", "start", F.col("bin").alias("at"), ((F.col("h") - F.col("upto") + F.col("k")) / F.col("k")).alias("part"))


def _starts(rows: DataFrame, scratch: Scratch) -> DataFrame:
    """First estimates of each group: medians, and quartile ranges with no correlation (0), with the
    correlation of the squashed statistics (1) and with that of their directions (2)."""
    long = rows.select("g", F.posexplode(F.array(*_X)).alias("k", "x")).select("g", "k", F.floor(64 * F.col("x")).alias("bin")).groupBy("g", "k", "bin").agg(F.count("*").alias("c"))
    share = F.sum("c").over(Window.partitionBy("g", "k").orderBy("bin")) / F.sum("c").over(Window.partitionBy("g", "k"))
    at = lambda least: F.min(F.when(F.col("share") >= least, F.col("bin"))) / 64 + 1 / 128
    quartiles = long.withColumn("share", share).groupBy("g", "k").agg(at(0.5).alias("mid"), (at(0.75) - at(0.25)).alias("wide"))
    ordered = quartiles.groupBy("g").agg(F.sort_array(F.collect_list(F.struct("k", "mid", "wide"))).alias("a"))
    wide = F.array(*[F.greatest(F.col("a")[i]["wide"] / 1.349, F.lit(LEAST_SD[i])) for i in range(len(_X))])
    scaled = scratch.save(ordered.select("g", F.col("a.mid").alias("mid"), wide.alias("wide")), "scales", few=True)
    z = [(F.col(x) - F.col("mid")[i]) / F.col("wide")[i] for i, x in enumerate(_X)]
    both = rows.join(scaled, "g").select("g", *[c.alias(f"z{i}") for i, c in enumerate(z)])
    z = [F.col(f"z{i}") for i in range(len(_X))]
    long_ = F.greatest(F.sqrt(sum((c * c for c in z[1:]), z[0] * z[0])), F.lit(1e-9))
    squashed, turned = _moments(both.withColumn("start", F.lit(1)), [F.tanh(c) for c in z], F.lit(1.0)), _moments(both.withColumn("start", F.lit(2)), [c / long_ for c in z], F.lit(1.0))

    def run(batches):
        for batch in batches:
            n, s, q, mid, wide, kind = (batch.column(k).to_pylist() for k in (2, 3, 4, 5, 6, 1))
            found = []
            for k, a, b, m, w, start in zip(n, s, q, mid, wide, kind):
                w, c = np.array(w), np.eye(len(_X))
                if start:
                    c = _full(np.array(b) / k) - (np.outer(a, a) / k**2 if start == 1 else 0)
                    sd = np.sqrt(np.maximum(np.diag(c), 1e-12))
                    c = c / np.outer(sd, sd)
                    np.fill_diagonal(c, 1.0)
                found.append((k, np.array(m), c * np.outer(w, w)))
            yield _estimate_rows(batch, 2, found)

    plain = squashed.withColumn("start", F.lit(0))
    every = plain.unionByName(squashed).unionByName(turned).join(scaled, "g")
    return scratch.save(every.select("g", "start", "n", "s", "q", "mid", "wide").mapInArrow(run, "g string, start int, " + _ESTIMATE), "start", few=True)


def least_determinant(rows: DataFrame, scratch: Scratch) -> DataFrame:
    """(g, start, m, p, logdet) of each group of ``rows`` (g, x0..): the estimate with the least determinant met."""
    estimate, step = _starts(rows, scratch), 0
    while True:
        far = rows.join(estimate.select("g", "start", "m", "p"), "g").withColumn("d2", _distance())
        near = far.join(_order_bins(far, SHARE), ["g", "start"]).withColumn("bin", _bin()).where("bin <= at")
        moved = _estimates(_moments(near, [F.col(x) for x in _X], F.when(F.col("bin") < F.col("at"), 1.0).otherwise(F.col("part"))))
        moved = moved.withColumn("now", F.struct("logdet", "m", "p"))
        if step:  # the starts' own determinants are of no subset
            moved = moved.join(estimate.select("g", "start", F.col("best").alias("before")), ["g", "start"])
            falls = F.col("before.logdet") - F.col("logdet")
            moved = moved.select("g", "start", "m", "p", F.when(falls > 0, F.col("now")).otherwise(F.col("before")).alias("best"), falls.alias("falls"))
        else:
            moved = moved.select("g", "start", "m", "p", F.col("now").alias("best"), F.lit(1.0).alias("falls"))
        after = scratch.save(moved, "estimate", few=True)
        most = after.agg(F.max("falls")).first()[0]
        scratch.drop(estimate)
        estimate, step = after, step + 1
        if most is None or most <= FALL:  # falls are bounded below by the floors, so this comes
            break
    best = estimate.groupBy("g").agg(F.min_by(F.struct("start", "best"), F.struct("best.logdet", "start")).alias("e"))
    return best.select("g", "e.start", "e.best.m", "e.best.p", "e.best.logdet")


def reweighted(rows: DataFrame, best: DataFrame, scratch: Scratch) -> DataFrame:
    """(g, start, the estimate) from all rows that are near at the 97.5 % point, scaled by the median distance."""
    far = rows.join(best, "g").withColumn("d2", _distance())
    scale = F.pow(2.0, (F.col("at") + 0.5) / BINS) / chi_square_quantile(0.5, len(_X))
    near = far.join(_order_bins(far, 0.5), ["g", "start"]).where(F.col("d2") <= chi_square_quantile(0.975, len(_X)) * F.greatest(scale, F.lit(0.05)))
    return scratch.save(_estimates(_moments(near, [F.col(x) for x in _X], F.lit(1.0))), "best", few=True)


def _drawn(own: DataFrame, above: DataFrame, keys: list[str]) -> DataFrame:
    """Estimates of ``own`` (g, keys, estimate) drawn to those of the level above, as ``PRIOR`` rows."""
    kinds = {"n": "double", "m": "array<double>", "c": "array<double>"}
    both = own.select("g", *[k for k in keys if k != "g"], *kinds).join(above.select(*keys[-1:], *[F.col(k).alias(f"{k}_") for k in kinds]), keys[-1:])
    names = ["g", *[k for k in keys if k != "g"]]

    def run(batches):
        for batch in batches:
            r = batch.to_pydict()
            mixed = []
            for n, m, c, m_, c_ in zip(r["n"], r["m"], r["c"], r["m_"], r["c_"]):
                part = n / (n + PRIOR)
                mixed.append((n, part * np.array(m) + (1 - part) * np.array(m_), _full(part * np.array(c) + (1 - part) * np.array(c_))))
            yield _estimate_rows(batch, len(names), mixed)

    return both.select(*names, *kinds, "m_", "c_").mapInArrow(run, ", ".join(f"{k} string" for k in names) + ", " + _ESTIMATE)


def cutoff(n: float, free: int, median: float) -> float:
    """Bound on the distances of a group of n rows from its number of free statistics and the median distance."""
    scale = max(median / chi_square_quantile(0.5, free), LEAST_SCALE) if free else 1.0
    return scale * chi_square_quantile(1 - BEYOND / max(n, 1), max(free, 1))


def _cutoffs(sized: DataFrame) -> DataFrame:
    """cell, n, m, p, cutoff from the bins of the medians of a cell (at), its language and the corpus."""

    def run(batches):
        for batch in batches:
            r = batch.to_pydict()
            found = []
            for n, up, free, bins in zip(r["n"], r["up"], r["free"], zip(r["at"], r["at_pool"], r["at_all"])):
                own, pool, every = ((b + 0.5) / BINS for b in bins)
                pool = (up * pool + PRIOR * every) / (up + PRIOR)
                found.append(cutoff(n + PRIOR, free, 2 ** ((n * own + PRIOR * pool) / (n + PRIOR))))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *batch.columns[-2:], pa.array(found, pa.float64())], names=["cell", "n", "m", "p", "cutoff"])

    columns = ["cell", "n", "up", "free", "at", "at_pool", "at_all", "m", "p"]
    return sized.select(*columns).mapInArrow(run, "cell string, n long, m array<double>, p array<double>, cutoff double")


def fit(measured: DataFrame, scratch: Scratch) -> DataFrame:
    """cell, n, m, p, cutoff of each (lang, source), over all rows that pass the base rules."""
    rows = measured.where("not base_failed")
    levels = {"cell": F.concat(F.lit("c"), "cell"), "pool": F.concat(F.lit("l"), "pool"), "all": F.lit("a")}
    cells = scratch.save(rows.groupBy(*[k.alias(n) for n, k in levels.items()]).agg(F.count("*").alias("n")), "cells", few=True)
    grouped = rows.select(F.explode(F.array(*levels.values())).alias("g"), *_X)
    best = reweighted(grouped, least_determinant(grouped, scratch), scratch)
    of = lambda name: cells.groupBy(*list(levels)[list(levels).index(name):]).agg(F.sum("n").cast("double").alias("n")).withColumn("g", F.col(name))
    with_rows = lambda name: best.drop("n").join(of(name), "g")
    top = scratch.save(with_rows("all").select("g", "all", "n", "m", "c", "p", "free", "logdet"), "top", few=True)
    pools = scratch.save(_drawn(with_rows("pool"), top, ["g", "pool", "all"]), "pools", few=True)
    own = scratch.save(_drawn(with_rows("cell"), pools, ["g", "cell", "pool"]), "own", few=True)
    every = top.select("g", "m", "p").unionByName(pools.select("g", "m", "p")).unionByName(own.select("g", "m", "p"))
    far = grouped.join(every, "g").withColumn("start", F.lit(0)).withColumn("d2", _distance())
    middle = scratch.save(_order_bins(far, 0.5).select("g", "at"), "middles", few=True)
    at = lambda name, alias: middle.select(F.col("g").alias(name), F.col("at").alias(alias))
    sized = own.select("cell", "m", "p", "free").join(cells, "cell").join(pools.select("pool", F.col("n").alias("up")), "pool")
    sized = sized.join(at("cell", "at"), "cell").join(at("pool", "at_pool"), "pool").join(at("all", "at_all"), "all")
    return scratch.save(_cutoffs(sized).withColumn("cell", F.expr("substring(cell, 2)")), "final", few=True)


def judge(measured: DataFrame, model: DataFrame) -> DataFrame:
    """Adds ``distance`` (null where the base rules reject), the rows its estimate rests on and ``kept``."""
    far = measured.join(model, "cell", "left").withColumn("distance", F.when(F.col("m").isNotNull() & ~F.col("base_failed"), _distance()))
    return far.withColumn("kept", ~F.col("base_failed") & ~F.coalesce(F.col("distance") > F.col("cutoff"), F.lit(False)))


def quality(docs: DataFrame) -> DataFrame:
    """doc_id, base counts, base_failed, kept, distance, group_rows (of the row's lang and source that
    pass the base rules; null where none does) for every row.

    Null and empty texts have no word and fail the base rule.  Null lang or source is a value of its
    own.  Repeated rows count each; further columns are ignored; an empty table gives no rows.
    """
    scratch = Scratch(docs.sparkSession, "quality")
    measured = scratch.save(measure(docs), "measured")
    return judge(measured, fit(measured, scratch)).select("doc_id", *COUNTS, "base_failed", "kept", "distance", F.col("n").alias("group_rows"))


def keep_good(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that are kept, with all their columns.

    The statistics are worked out again for the verdict, so that no copy of the texts is written.
    """
    scratch, carry = Scratch(docs.sparkSession, "quality"), tuple(docs.columns)
    measured = scratch.save(measure(docs), "measured")
    model = fit(measured, scratch)
    scratch.drop(measured)
    return judge(measure(docs, carry), model).where("kept").select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(carry)])
