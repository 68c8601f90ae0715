"""Choice of method by its full bill."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession

from . import cost


def choose_method(n: int, l: int, alpha: float, eps: float) -> str:
    """naive, vector_iteration, use_probability or use_count.

    Repeated phases count: a batch repeats its passes in each, so short walks (alpha <= 9 / l for one
    phase) and very many walks are better served by single steps or vector iteration.
    """
    k = cost.walks_needed(n, eps)
    if cost.single_passes(l, alpha) >= l:
        return "naive" if k * l < n else "vector_iteration"
    if cost.batch_passes(l, alpha, k, n) >= l and n <= k * math.sqrt(l / alpha):
        return "vector_iteration"
    return "use_count" if eps < math.sqrt(l / alpha) / n else "use_probability"


def explain_plan(spark: SparkSession, n: int, l: int, eps: float, memory_words: float = math.inf, max_passes: float = math.inf, alphas=None) -> DataFrame:
    """Rows (method, alpha, passes, space, fits) for a grid of sampling rates."""
    alphas = alphas or sorted({1.0, l ** (-1 / 3), l**-0.5, max(9 / l, 1 / l)} - {a for a in [9 / l] if a > 1}, reverse=True)
    rows = []
    for a in alphas:
        k = cost.walks_needed(n, eps)
        rows += [(m, float(a), float(p), float(s), bool(p <= max_passes and s <= memory_words)) for m, p, s in cost.bills(n, l, min(a, 1.0), k, eps)]
    return spark.createDataFrame(rows, "method string, alpha double, passes double, space double, fits boolean")


def regime(name: str, n: int, l: int) -> dict:
    """Parameters of the named regimes."""
    return {
        "all_anchors": {"alpha": 1.0}, "cuberoot_n": {"alpha": n ** (-1 / 3)}, "n_over_l": {"k": max(1, n // l), "alpha": l ** (-1 / 3)},
        "heavy_nodes": {"alpha": l**-0.5, "eps": l / n}, "all_nodes": {"alpha": 1.0, "eps": 1 / n}, "few_passes": {"alpha": 1.0}, "small_space": {"alpha": 1 / l},
    }[name]
