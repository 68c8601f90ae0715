"""The bills: passes and space of every method as functions of its parameters.

Unit constants, logarithmic factors left out unless a function says otherwise.
"""

from __future__ import annotations

import math


def plan_params(l: int, alpha: float, s: int | None = None, w: int | None = None, force: bool = False) -> tuple[int, int]:
    """(fan-out s, hop length w) with the least number of passes: s = sqrt(l alpha), w = sqrt(l / alpha)."""
    if l and alpha < 1 / l and not force:
        raise ValueError(f"alpha below 1/l = {1 / l:.4g}: fan-out would be below one edge")
    s = max(1, math.ceil(math.sqrt(l * alpha) - 1e-9)) if s is None else s
    w = min(max(l, 1), max(1, math.ceil(math.sqrt(l / alpha) - 1e-9))) if w is None else w
    return s, w


def single_passes(l, alpha):
    return 3 * math.sqrt(l / alpha)


def single_space(n, l, alpha):
    return n * alpha + math.sqrt(l / alpha)


def explicit_passes(l, alpha, s, w):
    return w + l / s + l / (w * alpha)


def explicit_space(n, l, alpha, s, w):
    return n * alpha + s * (l / w + 1 / alpha)


def naive(l):
    return l, l


def one_pass(n, l):
    return 1, n * l


def vector_iteration(n, l):
    return l, n


def naive_batch_space(n, l, alpha, k):
    return k * single_space(n, l, alpha)


def use_probability_space(n, l, alpha, k):
    return n * alpha + k * math.sqrt(l / alpha) + k * l * alpha


def use_count_space(n, l, alpha, k):
    return alpha * n * math.sqrt(l * alpha) + k * math.sqrt(l / alpha) + l


def phases(k, n, c=2.0):
    """Number of batches until one of them has k walks."""
    return max(0, math.ceil(math.log2(max(1.0, k / (c * math.log(max(n, 3))))))) + 1


def batch_passes(l, alpha, k, n, c=2.0):
    return single_passes(l, alpha) * phases(k, n, c)


def walks_needed(n: int, eps: float) -> int:
    """Walks whose endpoint shares are within sqrt(eps p) + eps of every p, with high probability."""
    return math.ceil(math.log(max(n, 2)) / eps)


def additive_envelope(p, eps):
    return math.sqrt(eps * p) + eps


def use_probability_bound(p, j):
    return math.sqrt(p / 2**j) + 1 / 2**j


def use_count_bound(q, j, l, w):
    return math.sqrt(q / 2**j * l / w) + l / (w * 2**j)


def mixing_space(n, m_time, alpha, eps, directed=False):
    power = n ** (2 / 3) if directed else math.sqrt(n)
    first = n ** (2 / 3) * math.sqrt(m_time / alpha) if directed else math.sqrt(m_time * n / alpha)
    return n * alpha + (first + m_time * alpha * power) / eps**2


def pagerank_heavy(n, m_time):
    """Passes and space when nodes of rank above M/n are wanted."""
    return m_time**0.75, n * m_time**-0.25


def trivial_product(n, l):
    return n * l


def samples_needed(n, eps, kind="identity", c=1.0):
    power, degree = {"identity": (0.5, 2.0), "closeness": (2 / 3, 4 / 3)}[kind]
    return math.ceil(c * n**power * eps**-degree * math.log(max(n, 3)))


def bills(n, l, alpha, k, eps) -> list[tuple[str, float, float]]:
    """(method, passes, space) of every method for one setting."""
    s, w = plan_params(l, alpha, force=True)
    return [
        ("naive", float(l), float(l)), ("random_order", float(l), 1.0), ("one_pass", 1.0, float(n * l)), ("vector_iteration", float(l), float(n)),
        ("single_walk", single_passes(l, alpha), single_space(n, l, alpha)), ("single_walk_explicit", explicit_passes(l, alpha, s, w), explicit_space(n, l, alpha, s, w)),
        ("all_anchors", 3 * math.sqrt(l), float(n)), ("naive_batch", single_passes(l, alpha), naive_batch_space(n, l, alpha, k)),
        ("use_probability_batch", batch_passes(l, alpha, k, n), use_probability_space(n, l, alpha, k)), ("use_count_batch", batch_passes(l, alpha, k, n), use_count_space(n, l, alpha, k)),
        ("distribution", batch_passes(l, alpha, walks_needed(n, eps), n), use_probability_space(n, l, alpha, 1 / eps)), ("pagerank_heavy", *pagerank_heavy(n, l)),
        ("mixing_undirected", single_passes(l, alpha), mixing_space(n, l, alpha, eps)), ("mixing_directed", single_passes(l, alpha), mixing_space(n, l, alpha, eps, True)), ("trivial_product", 1.0, float(trivial_product(n, l))),
    ]
