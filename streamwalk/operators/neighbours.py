"""Nearest neighbours of every vector by dot product: all pairs, two blocks of vectors at a time."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Mean number of vectors in a block, and rows of the product held at once.
BLOCK, STRIP = 2048, 512
FOUND = "src long, dst long, kind int, d double"


def _matrix(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Vectors as rows padded to one length, and which of their elements are there."""
    lists = column.to_pylist() if column.null_count else None
    flat = None if lists is not None else column.combine_chunks()
    if flat is not None and len(flat) and not flat.flatten().null_count:
        size = np.diff(flat.offsets.to_numpy())
        if (size == size[0]).all():
            x = flat.flatten().to_numpy().astype(np.float64).reshape(len(flat), int(size[0]))
            return x, np.ones(x.shape, bool)
    lists = [v or [] for v in (lists if lists is not None else column.to_pylist())]
    x = np.zeros((len(lists), max(map(len, lists), default=0)))
    there = np.zeros(x.shape, bool)
    for i, v in enumerate(lists):
        there[i, : len(v)] = [e is not None for e in v]
        x[i, : len(v)] = [0.0 if e is None else e for e in v]
    return x, there


def _useful(ids: np.ndarray, x: np.ndarray, there: np.ndarray, k: int) -> np.ndarray:
    """Rows that can be among the k best of any other: of equal vectors those of the k + 1 least ids."""
    raw = np.ascontiguousarray(np.hstack([x.view(np.uint8).reshape(len(x), -1), there.view(np.uint8)]))
    if not raw.shape[1]:
        same = np.zeros(len(ids), np.int64)
    else:
        same = np.unique(raw.view(f"V{raw.shape[1]}").ravel(), return_inverse=True)[1]
    order = np.lexsort((ids, same))
    s, i = same[order], ids[order]
    group, other = np.r_[True, s[1:] != s[:-1]], np.r_[True, (s[1:] != s[:-1]) | (i[1:] != i[:-1])]
    number = np.cumsum(other)
    rank = number - np.repeat(number[group], np.diff(np.r_[np.flatnonzero(group), len(s)]))
    return np.sort(order[rank <= k])


def _best(qid, q, q_there, cid, c, c_there, k: int):
    """src, dst, kind, d of the k best candidates of each query: d is minus the dot product summed from
    the first element on, kind 0 for not-a-number, 1 for numbers, 2 for no element in common."""
    out = []
    plain = c_there.all() and np.isfinite(c).all() and c.shape == (len(cid), q.shape[1]) and q.shape[1] > 0
    long = np.sqrt((c * c).sum(axis=1)).max(initial=0.0) if plain else 0.0
    for lo in range(0, len(qid) if len(cid) else 0, STRIP):
        x, there, own = q[lo : lo + STRIP], q_there[lo : lo + STRIP], qid[lo : lo + STRIP]
        same = own[:, None] == cid[None, :]
        if plain and there.all() and np.isfinite(x).all():
            near = np.where(same, -np.inf, x @ c.T)
            least = np.partition(near, -k, axis=1)[:, -k] if near.shape[1] > k else np.full(len(x), -np.inf)
            # another order of the sum may move each product by this much
            slack = 2 * x.shape[1] * np.finfo(float).eps * np.sqrt((x * x).sum(axis=1)) * long
            a, b = np.nonzero((near >= (least - 2 * slack)[:, None]) & ~same)
            d, kind = np.zeros(len(a)), np.ones(len(a), np.int32)
            for t in range(x.shape[1]):
                d += x[a, t] * c[b, t]
        else:
            width = min(x.shape[1], c.shape[1])
            total, met = np.zeros(same.shape), np.zeros(same.shape, bool)
            with np.errstate(invalid="ignore", over="ignore"):
                for t in range(width):
                    both = there[:, t, None] & c_there[None, :, t]
                    total += np.where(both, x[:, t, None] * c[None, :, t], 0.0)
                    met |= both
            a, b = np.nonzero(~same)
            d, kind = total[a, b], np.where(met[a, b], np.where(np.isnan(total[a, b]), 0, 1), 2).astype(np.int32)
            d = np.where(kind == 1, d, 0.0)
        d = 0.0 - d
        order = np.lexsort((cid[b], d, kind, a))
        a, b, d, kind = a[order], b[order], d[order], kind[order]
        first = np.r_[True, a[1:] != a[:-1]] if len(a) else np.zeros(0, bool)
        place = np.arange(len(a)) - np.repeat(np.flatnonzero(first), np.diff(np.r_[np.flatnonzero(first), len(a)]))
        keep = place < k
        out.append((own[a[keep]], cid[b[keep]], kind[keep], d[keep]))
    return [np.concatenate(z) for z in zip(*out)] if out else None


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """src, dst: each vector's k best others by dot product in doubles, ties to smaller ids.

    ``vectors`` has vec_id and embedding.  Vectors are dealt to blocks by their ids, and every two blocks
    meet in one group, so no task holds more than two.  A matrix product only leaves out what cannot be
    among the best; what is left is summed element by element.  Elements that are missing on one side
    don't count; pairs without a common element come last, products that are no number first.
    """
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("e")).where("vec_id is not null")
    blocks = max(1, math.ceil(v.count() / BLOCK))
    dealt = v.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks))).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    met = dealt.select(F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), (F.col("block") > F.col("other")).alias("upper"), "vec_id", "e")

    def run(table):
        ids, upper = table.column("vec_id").to_numpy(), table.column("upper").to_numpy()
        x, there = _matrix(table.column("e"))
        parts = [np.flatnonzero(~upper), np.flatnonzero(upper)]
        one = table.column("low")[0] == table.column("high")[0]  # a block and itself
        found = []
        for mine, others in [(parts[0], parts[0])] if one else [parts, parts[::-1]]:
            if len(others):
                others = others[_useful(ids[others], x[others], there[others], k)]
                found.append(_best(ids[mine], x[mine], there[mine], ids[others], x[others], there[others], k))
        found = [f for f in found if f]
        src, dst, kind, d = [np.concatenate(z) for z in zip(*found)] if found else [np.empty(0, t) for t in (np.int64, np.int64, np.int32, float)]
        return pa.table({"src": src, "dst": dst, "kind": kind, "d": d})

    best = met.groupBy("low", "high").applyInArrow(run, FOUND)
    rank = F.row_number().over(Window.partitionBy("src").orderBy("kind", "d", "dst"))
    return best.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst")
