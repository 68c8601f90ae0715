"""Distribution testers, and the mixing time they give."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.cost import samples_needed
from .batch import _starts, batch_walks, batch_walks_in_one, one_task_suffices
from .network import Network
from .walks import naive_walk


class NotMixed(RuntimeError):
    pass


# --- samplers -----------------------------------------------------------------------------------

#: Runs of slots (two for each distinct edge at most) up to which a chain is simulated in one worker's memory.
LOCAL_RUNS = 4_000_000


def _hash(*parts) -> np.ndarray:
    """Whole numbers of 64 bits from whole-number arrays, the same on every run."""
    x = np.zeros(1, np.uint64)
    for p in parts:
        x = (x ^ np.asarray(p).astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x ^= x >> np.uint64(31)
    return x


def simulate(net: Network, starts: DataFrame, l: int, seed: int = 0, lazy: bool = False) -> DataFrame:
    """walk_id, pos after l steps with the runs of slots held by each worker; their number is checked first."""
    size = net.runs.count()
    if size > LOCAL_RUNS:
        raise ValueError(f"{size} runs of slots; the local sampler takes {LOCAL_RUNS}, use the stitched one")
    nodes = net.nodes.orderBy("idx").select("node", "out_w").toArrow()
    names, width = (nodes.column(c).to_numpy() for c in ("node", "out_w"))
    rows = net.runs.orderBy("src", "lo").select("src", "lo", "dst").toArrow()
    src, low, dst = (rows.column(c).to_numpy() for c in ("src", "lo", "dst"))
    first = np.concatenate([[0], np.cumsum(width)[:-1]])
    begin, dst = first[np.searchsorted(names, src)] + low, np.searchsorted(names, dst)  # numbers follow the order of the nodes
    beta, to_any, n = net.g.reset, net.g.sink_policy == "reset", len(names)

    def run(batches):
        for batch in batches:
            walk = batch.column(0).to_numpy().astype(np.uint64)
            start = batch.column(1).to_numpy(zero_copy_only=False)
            at = np.minimum(np.searchsorted(names, start), n - 1)
            if (names[at] != start).any():
                raise KeyError("a start is no node of the graph")
            for step in range(1, l + 1):
                u = _hash(seed, 1, walk, step)
                w = width[at]
                slot = first[at] + (u % np.maximum(w, 1).astype(np.uint64)).astype(np.int64)
                to = np.where(w > 0, dst[np.maximum(np.searchsorted(begin, slot, side="right") - 1, 0)] if len(dst) else at, at)
                jump = (w == 0) & to_any
                if beta:
                    jump |= _hash(seed, 2, walk, step) < np.uint64(int(beta * 2**63) * 2)
                to = np.where(jump, (_hash(seed, 3, walk, step) % np.uint64(n)).astype(np.int64), to)
                if lazy:
                    to = np.where(_hash(seed, 4, walk, step) % np.uint64(2) == 0, at, to)
                at = to
            yield pa.RecordBatch.from_pydict({"walk_id": pa.array(walk.astype(np.int64)), "pos": pa.array(names[at])})

    return starts.select("walk_id", "start").mapInArrow(run, "walk_id long, pos long")


def sample_at(net: Network, start, l: int, k: int, alpha: float = 1.0, seed: int = 0, sampler: str = "stitched", lazy: bool = False) -> DataFrame:
    """k endpoints (node) of walks of length l; samplers stitched (in one task if that suffices, by the same tosses), naive and local."""
    if l == 0:
        return _starts(net, start, k, seed, 0).select(F.col("start").alias("node"))
    if sampler == "local":
        return simulate(net, _starts(net, start, k, seed, l), l, seed, lazy).select(F.col("pos").alias("node"))
    if lazy:
        raise ValueError("lazy walks need the local sampler")
    if sampler == "naive":
        return naive_walk(net, _starts(net, start, k, seed, l), l, seed).select(F.element_at("path", -1).alias("node"))
    if one_task_suffices(net, l, k, alpha):
        return batch_walks_in_one(net, start, l, k, alpha, seed=seed).select(F.col("pos").alias("node"))
    return batch_walks(net, start, l, k, alpha, seed=seed)[0].select(F.col("pos").alias("node"))


# --- testers ------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Verdict:
    accept: bool
    statistic: float
    threshold: float


def _counts(samples: DataFrame) -> DataFrame:
    return samples.groupBy("node").agg(F.count("*").alias("x"))


def test_identity(samples: DataFrame, pmf: DataFrame, eps: float, stat: str = "collision") -> Verdict:
    """Whether samples (node) come from pmf (node, p), or from one at L1 distance eps or more.

    collision: nodes are put in buckets of nearly equal p, those of tiny p in one; the buckets'
    shares are compared, and inside each bucket the rate of equal pairs with that of the pmf.
    chi2: sum of ((x - k p)^2 - x) / (k p); only seen nodes and the mass of the rest are needed.
    plugin: L1 distance of the empirical distribution, less its expected value under the pmf.
    """
    seen = _counts(samples)
    k, n = samples.count(), pmf.count()
    if not k:
        return Verdict(True, 0.0, 0.0)
    if stat == "plugin":
        both = pmf.join(seen, "node", "full").select(F.coalesce("p", F.lit(0.0)).alias("p"), F.coalesce("x", F.lit(0)).alias("x"))
        l1, null = both.agg(F.sum(F.abs(F.col("x") / k - F.col("p"))), F.sum(F.sqrt(2 * F.col("p") * (1 - F.least("p", F.lit(1.0))) / (math.pi * k)))).first()
        return Verdict(l1 - null <= eps, l1 - null, eps)
    if stat == "chi2":
        both = seen.join(pmf, "node", "left").select("x", F.greatest(F.coalesce("p", F.lit(0.0)), F.lit(1e-9 / n)).alias("p"))
        value, mass = both.agg(F.sum(((F.col("x") - k * F.col("p")) ** 2 - F.col("x")) / (k * F.col("p"))), F.sum("p")).first()
        value += k * max(0.0, 1 - mass)
        limit = max(k * eps**2 / 2, 3 * math.sqrt(2 * n))
        return Verdict(value <= limit, value, limit)
    heavy = F.floor(F.log(F.lit(n) * F.col("p")) / math.log(1 + eps / 4))
    bucketed = pmf.withColumn("bucket", F.when(F.col("p") < eps / (4 * n), F.lit(None)).otherwise(heavy))
    joined = bucketed.join(seen, "node", "full").withColumns({"p": F.coalesce("p", F.lit(0.0)), "x": F.coalesce("x", F.lit(0))})
    per = joined.groupBy("bucket").agg(F.sum("p").alias("p"), F.sum("x").alias("x"), F.sum(F.col("p") ** 2).alias("p2"), F.sum(F.col("x") * (F.col("x") - 1)).alias("pairs"))
    noise = F.sqrt(2 * F.col("p") * (1 - F.least("p", F.lit(1.0))) / (math.pi * k))
    coarse = F.sum(F.abs(F.col("x") / k - F.col("p")) - noise)
    # equal pairs expected inside a bucket given its samples, and their spread
    rate = F.col("p2") / F.col("p") ** 2
    expected = F.col("x") * (F.col("x") - 1) * rate
    excess = F.max(F.when((F.col("x") >= 8) & (F.col("p") > 0) & F.col("bucket").isNotNull(), (F.col("pairs") - expected * (1 + eps**2)) / F.sqrt(expected + 1)))
    gap, worst = per.agg(coarse, excess).first()
    value = max(gap / (eps / 2), (worst if worst is not None else 0.0) / 4)
    return Verdict(value <= 1, value, 1.0)


def test_closeness(x: DataFrame, y: DataFrame, eps: float, stat: str = "collision") -> Verdict:
    """Whether two samples (node) come from one distribution, or from two at L1 distance eps or more.

    Nodes seen often are compared by their shares, the others by sum((x - y)^2 - x - y).
    """
    kx, ky = x.count(), y.count()
    k = max(1, min(kx, ky))
    both = _counts(x).join(_counts(y).withColumnRenamed("x", "y"), "node", "full").select(F.coalesce("x", F.lit(0)).alias("x"), F.coalesce("y", F.lit(0)).alias("y"))
    n = max(1, both.count())
    if stat == "plugin":
        l1, null = both.agg(F.sum(F.abs(F.col("x") / max(kx, 1) - F.col("y") / max(ky, 1))), F.sum(F.sqrt((F.col("x") / max(kx, 1) ** 2 + F.col("y") / max(ky, 1) ** 2) * 2 / math.pi))).first()
        return Verdict((l1 or 0) - (null or 0) <= eps, (l1 or 0) - (null or 0), eps)
    often = (F.col("x") + F.col("y")) >= max(8.0, 2 * k * n ** (-2 / 3))
    gap, null, light, size = both.agg(
        F.sum(F.when(often, F.abs(F.col("x") / max(kx, 1) - F.col("y") / max(ky, 1))).otherwise(0.0)), F.sum(F.when(often, F.sqrt((F.col("x") + F.col("y")) * 2 / math.pi) / k).otherwise(0.0)),
        F.sum(F.when(~often, (F.col("x") - F.col("y")) ** 2 - F.col("x") - F.col("y")).otherwise(0)), F.sum(F.when(~often, F.col("x") + F.col("y")).otherwise(0)),
    ).first()
    limit = max(k**2 * eps**2 / (4 * n), 3 * math.sqrt(2 * float(size or 0) + 1))
    value = max(((gap or 0) - (null or 0)) / (eps / 2), float(light or 0) / limit)
    return Verdict(value <= 1, value, 1.0)


# --- search -------------------------------------------------------------------------------------


def double_then_bisect(accept: Callable[[int], bool], l_max: int, probes: list | None = None) -> int:
    """Least accepted l if acceptance is monotone: 0, 1, 2, 4, ... and then halving."""
    tried: dict[int, bool] = {}

    def ask(l: int) -> bool:
        if l not in tried:
            tried[l] = accept(l)
            if probes is not None:
                probes.append(l)
        return tried[l]

    if ask(0):
        return 0
    low, high = 0, 1
    while not ask(high):
        low, high = high, 2 * high
        if high > l_max:
            raise NotMixed(f"no acceptance up to {l_max} steps")
    while high - low > 1:
        mid = (low + high) // 2
        low, high = (low, mid) if ask(mid) else (mid, high)
    return high


@dataclass
class Mixing:
    length: int
    probes: list = field(default_factory=list)
    bracket: tuple[float, float] | None = None


def lag_default(eps: float) -> int:
    return math.ceil(1 / eps)


def mixing_time(net: Network, eps: float, start, directed: bool = False, tester: str = "collision", alpha: float = 1.0, votes: int = 3, l_max: int = 1 << 12, lag=None, walks: int | None = None, sampler: str = "stitched", seed: int = 0, lazy: bool = False, preset: str | None = None, check: bool = True) -> Mixing:
    """Walk length after which endpoints look eps-near the stationary distribution.

    Undirected graphs are tested against deg / 2m.  Directed ones compare lengths l and l + lag (a
    number, ``double``, or 1/eps): that two lengths look alike does not prove stationarity, and slow
    chains may be accepted early.  Presets set the sampling rate: few_passes to 1, small_space to one
    over the length that is tried, so that it falls as the search goes on.
    """
    if check and not directed and not lazy and net.g.reset == 0:
        from .structure import components, is_bipartite

        if components(net.g, net.scratch).select("label").distinct().count() > 1:
            raise NotMixed("the graph is not connected")
        if is_bipartite(net.g, net.scratch):
            raise NotMixed("the graph is bipartite; use lazy walks or resets")
    if preset not in (None, "few_passes", "small_space"):
        raise ValueError(preset)
    if preset == "few_passes":
        alpha = 1.0
    kind = "closeness" if directed else "identity"
    k = walks or samples_needed(net.n, eps, kind)
    pmf = None
    if not directed:
        from .distributions import stationary

        pmf = net.scratch.save(stationary(net), "pi")

    def accept(l: int) -> bool:
        yes, rate = 0, 1.0 / max(l, 1) if preset == "small_space" else alpha
        for vote in range(votes):
            a = sample_at(net, start, l, k, rate, seed * 1000 + vote, sampler, lazy)
            if directed:
                further = 2 * l if lag == "double" else l + (lag or lag_default(eps))
                b = sample_at(net, start, max(further, l + 1), k, rate, seed * 1000 + 500 + vote, sampler, lazy)
                yes += test_closeness(a, b, eps, tester).accept
            else:
                yes += test_identity(a, pmf, eps, tester).accept
            if 2 * yes > votes or 2 * (vote + 1 - yes) > votes:
                break
        return 2 * yes > votes

    probes: list[int] = []
    length = double_then_bisect(accept, l_max, probes)
    net.ledger.probes = probes
    return Mixing(length, probes)


test_identity.__test__ = test_closeness.__test__ = False  # not tests
