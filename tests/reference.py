"""Plain Python walks with the same coins, for small graphs."""

from streamwalk.functions.coins import coin_py, is_anchor_py
from streamwalk.plans.cost import plan_params


def slots(edges):
    """node -> list of targets by slot, from (src, dst, mult)."""
    out = {}
    for src, dst, mult in sorted(edges, key=lambda e: (e[0], e[1] % 16, e[1])):
        out.setdefault(src, []).extend([dst] * mult)
    return out


def naive(table, walk, start, l, seed):
    path = [start]
    for step in range(1, l + 1):
        to = table[path[-1]]
        path.append(to[coin_py(seed, "step", phase=0, walk=walk, step=step) % len(to)])
    return path


def hop(table, anchor, ordinal, w, seed, phase=0):
    path = [anchor]
    for step in range(1, w + 1):
        to = table[path[-1]]
        path.append(to[coin_py(seed, "hop", phase=phase, node=anchor, ordinal=ordinal, step=step) % len(to)])
    return path


def stitched(table, walk, start, l, alpha, seed, refill=False, w=None, s=None):
    """(path, spent anchors, repair rounds) of one walk that owns ordinal ``walk`` of every anchor, or,
    refillable, takes ordinals in turn."""
    s, w = plan_params(max(l, 1), alpha, s, w, force=True)
    path, spent, stall, rounds, repairing = [start], [], [], 0, False
    while len(path) - 1 < l:
        at = path[-1]
        if not repairing:
            if is_anchor_py(at, alpha, seed) and (refill or at not in spent) and len(path) - 1 + w <= l:
                ordinal = spent.count(at) + 1 if refill else walk
                spent.append(at)
                path += hop(table, at, ordinal, w, seed)[1:]
                continue
            stall, repairing = [at], True
        nodes = set(stall) if refill else {*spent, *stall}
        used = {}
        while len(path) - 1 < l and path[-1] in nodes and used.get(path[-1], 0) < s:
            at = path[-1]
            used[at] = used.get(at, 0) + 1
            to = table[at]
            path.append(to[coin_py(seed, "draw", phase=0, walk=walk, node=at, ordinal=used[at], step=rounds) % len(to)])
        rounds += 1
        at = path[-1]
        if len(path) - 1 < l and at not in nodes:
            if is_anchor_py(at, alpha, seed) and len(path) - 1 + w <= l:
                stall, repairing = [], False
            else:
                stall = [*stall, at]
    return path, spent, rounds
