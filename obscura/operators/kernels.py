"""Searches over one problem: volume paths, a threshold t, a balance alpha.

A problem has a list of terms, each a list of volumes from the term itself (1) to its
root. A solution is a level for each term. All searches share one tie rule: costs
are compared after rounding to nine decimals, equal costs by the level vector. So
that equal choices cost the same in whatever order their terms are added up, entropies
and local costs are whole numbers of 10**-12. Thresholds are tested on exact products
where entropies are those of uniform words.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import lru_cache
from itertools import product as cross
from math import comb, floor, log2, prod

import numpy as np

Vols = list[list[int]]
DIGITS = 9
UNIT = 10**12
#: Combinations that the exhaustive searches hold at a time.
BLOCK = 1 << 19
#: Products up to here are exact as doubles.
EXACT = float(1 << 53)

bits_of = lru_cache(1 << 20)(log2)


@dataclass
class Found:
    levels: tuple[int, ...]
    feasible: bool
    visited: int = 0
    exact: bool = True
    saturated: int = 0


@dataclass
class Scale:
    """Cost of level vectors of one problem; entropies replace log2 of the volumes if given."""

    vols: Vols
    t: float
    alpha: float
    ents: list[list[float]] | None = None
    m: int = field(init=False)

    def __post_init__(self) -> None:
        self.m = len(self.vols)
        if self.t < 1:
            raise ValueError("t must be at least 1")
        self.uniform = self.ents is None
        if self.ents is None:
            self.ents = [[bits_of(v) for v in p] for p in self.vols]
        self.target = log2(self.t)
        self.mean = self.target / self.m if self.m else 0.0
        self.wide = self.alpha / (self.m * self.m) if self.m else 0.0
        self.near = (1 - self.alpha) / self.m if self.m else 0.0
        self.h = [[floor(e * UNIT + 0.5) for e in p] for p in self.ents]
        self.q = [[floor(self.near * (e - self.mean) ** 2 * UNIT + 0.5) for e in p] for p in self.ents]

    def size(self, levels) -> int:
        return prod(p[l] for p, l in zip(self.vols, levels, strict=True))

    def total(self, levels) -> float:
        return sum(e[l] for e, l in zip(self.ents, levels, strict=True))

    def feasible(self, levels, strict: bool = False) -> bool:
        if self.uniform:
            n = self.size(levels)
            return n > self.t if strict else n >= self.t
        h = self.total(levels)
        return h > self.target + 1e-12 if strict else h >= self.target - 1e-12

    def global_cost(self, levels) -> float:
        return self.wide * (self.total(levels) - self.target) ** 2

    def local_cost(self, levels) -> float:
        return self.near * sum((e[l] - self.mean) ** 2 for e, l in zip(self.ents, levels, strict=True))

    def cost(self, levels) -> float:
        return self.global_cost(levels) + self.local_cost(levels)

    def rated(self, h, q):
        """Rounded cost of a total entropy and local cost in units, numbers or arrays."""
        return np.round(self.wide * (h / UNIT - self.target) ** 2 + q / UNIT, DIGITS)

    def sums(self, levels) -> tuple[int, int]:
        return sum(p[l] for p, l in zip(self.h, levels, strict=True)), sum(p[l] for p, l in zip(self.q, levels, strict=True))

    def key(self, levels) -> tuple[float, tuple[int, ...]]:
        return float(self.rated(*self.sums(levels))), tuple(levels)

    def roots(self) -> tuple[int, ...]:
        return tuple(len(p) - 1 for p in self.vols)

    def distinct(self) -> list[list[int]]:
        """Levels of each term that change the volume; the others cost the same and come later in the order."""
        if not self.uniform:
            return [list(range(len(p))) for p in self.vols]
        return [[l for l, v in enumerate(p) if not l or v != p[l - 1]] for p in self.vols]


def spread(parts: list[list], add) -> np.ndarray:
    """``add`` over every combination of one entry a part, in lexicographic order."""
    out = np.array(parts[0]) if parts else np.zeros(1)
    for p in parts[1:]:
        out = add.outer(out, np.array(p)).reshape(-1)
    return out


def exhaustive(s: Scale, objective: str, max_nodes: int | None = None) -> Found:
    """Every combination, a block of the last terms at a time; without cuts."""
    cut, n = s.m, 1
    while cut and n * len(s.vols[cut - 1]) <= BLOCK:
        cut -= 1
        n *= len(s.vols[cut])
    heads, tails = s.vols[:cut], s.vols[cut:]
    size = spread([[float(v) for v in p] for p in tails], np.multiply) if tails else np.ones(1)
    h = spread([np.array(p, np.int64) for p in s.h[cut:]], np.add) if tails else np.zeros(1, np.int64)
    q = spread([np.array(p, np.int64) for p in s.q[cut:]], np.add) if tails else np.zeros(1, np.int64)
    best, visited = None, 0
    for levels in cross(*(range(len(p)) for p in heads)):
        if max_nodes and visited >= max_nodes:
            break
        visited += n
        if s.uniform:
            own = prod(p[l] for p, l in zip(heads, levels, strict=True))
            products = size * float(own)
            ok = products >= s.t
        else:
            ok = (h + sum(p[l] for p, l in zip(s.h, levels, strict=False))) / UNIT >= s.target - 1e-12
        if objective == "domain":
            value = np.where(ok, products, np.inf)
        else:
            h0, q0 = sum(p[l] for p, l in zip(s.h, levels, strict=False)), sum(p[l] for p, l in zip(s.q, levels, strict=False))
            value = np.where(ok, s.rated(h + h0, q + q0), np.inf)
        k = int(value.argmin())
        if value[k] < np.inf and (best is None or value[k] < best[0]):
            best = (float(value[k]), levels, k)
    done = visited >= prod(len(p) for p in s.vols)
    if best is None:
        return Found(s.roots(), False, visited, done)
    rest = np.unravel_index(best[2], [len(p) for p in tails]) if tails else ()
    return Found((*best[1], *map(int, rest)), True, visited, done and (objective != "domain" or best[0] <= EXACT))


# -- least domain of at least t -------------------------------------------------


def least_domain_brute(s: Scale, max_nodes: int | None = None) -> Found:
    return exhaustive(s, "domain", max_nodes)


def least_domain_dfs(s: Scale, prune: str = "bound_stop", max_nodes: int | None = None) -> Found:
    """Depth-first, ancestors upward. Cuts: ``none``; ``bound``, a partial product above
    the best; ``bound_stop``, also leave at an exact hit; ``full``, also a branch that
    cannot reach t any more. But for ``none``, levels that repeat a volume are passed over."""
    reach = [1] * (s.m + 1)
    for i in range(s.m - 1, -1, -1):
        reach[i] = reach[i + 1] * s.vols[i][-1]
    best: list = [None, None]
    seen = [0]
    levels = [0] * s.m
    cut, stop, full = prune != "none", prune in ("bound_stop", "full"), prune == "full"

    options = [list(range(len(p))) for p in s.vols] if prune == "none" else s.distinct()

    def down(i: int, n: int) -> bool:
        if i == s.m:
            if n >= s.t and (best[0] is None or n < best[0]):
                best[0], best[1] = n, tuple(levels)
            return stop and best[0] == s.t
        for l in options[i]:
            seen[0] += 1
            if max_nodes and seen[0] > max_nodes:
                return True
            p = n * s.vols[i][l]
            if cut and best[0] is not None and p > best[0]:
                break
            if full and p * reach[i + 1] < s.t:
                continue
            levels[i] = l
            if down(i + 1, p):
                return True
        return False

    cut_short = down(0, 1) and not (stop and best[0] == s.t)
    return Found(best[1] or s.roots(), best[0] is not None, seen[0], not cut_short)


def least_domain_products(s: Scale) -> Found:
    """States are the products below t; a product that reaches t leaves the rest unclimbed."""
    states: dict[int, tuple[int, ...]] = {1: ()}
    best, visited = None, 0
    if s.t <= 1:
        return Found((0,) * s.m, True, 0)
    for i, path in enumerate(s.vols):
        new: dict[int, tuple[int, ...]] = {}
        for n, levels in states.items():
            for l, v in enumerate(path):
                visited += 1
                p, at = n * v, (*levels, l)
                if p >= s.t:
                    done = (p, at + (0,) * (s.m - i - 1))
                    if best is None or done < best:
                        best = done
                    break  # higher ancestors are no smaller
                if p not in new or at < new[p]:
                    new[p] = at
        states = new
    return Found(best[1], True, visited) if best else Found(s.roots(), False, visited)


# -- uniform protection ---------------------------------------------------------


def least_cost_brute(s: Scale, max_nodes: int | None = None) -> Found:
    return exhaustive(s, "cost", max_nodes)


def least_cost_dfs(s: Scale, prune: str = "both", max_nodes: int | None = None) -> Found:
    """Depth-first with cuts: ``none``; ``reached``, a partial text that meets the
    target and already costs the best; ``local``, a partial local cost of the best;
    ``both``; ``seeded``, both with the descent's result as first best; ``full``,
    seeded, and the terms still to come count with the least they can cost and must
    be able to reach the target. But for ``none``, levels that repeat a volume are passed over."""
    seed = descent(s) if prune in ("seeded", "full") else None
    start = s.key(seed.levels) if seed and seed.feasible else None
    best: list = [start]
    seen, short, mine = [0], [False], [0.0 if start is None else 1e-9]
    levels = [0] * s.m
    reached, local, full = prune in ("reached", "both", "seeded", "full"), prune in ("local", "both", "seeded", "full"), prune == "full"
    rest, reach = [0] * (s.m + 1), [0] * (s.m + 1)
    if full:
        for i in range(s.m - 1, -1, -1):
            rest[i], reach[i] = rest[i + 1] + min(s.q[i]), reach[i + 1] + max(s.h[i])
    goal = s.target * UNIT
    options = [list(range(len(p))) for p in s.vols] if prune == "none" else s.distinct()

    def hopeless(c: float) -> bool:
        """What costs as much as a text found on the way has greater levels; only a seed may lose to its equal."""
        return best[0] is not None and c > best[0][0] + (mine[0] or -0.49e-9)

    def down(i: int, h: int, q: int) -> None:
        if i == s.m:
            if s.feasible(levels):
                k = s.key(levels)
                if best[0] is None or k < best[0]:
                    best[0], mine[0] = k, 0.0
            return
        for l in options[i]:
            e, c = s.h[i][l], s.q[i][l]
            seen[0] += 1
            if max_nodes and seen[0] > max_nodes:
                short[0] = True
                return
            h2, q2 = h + e, q + c
            if full and h2 + reach[i + 1] < goal - 1e6:
                continue
            if local and hopeless((q2 + rest[i + 1]) / UNIT):
                continue
            if reached and h2 >= goal and hopeless((q2 + rest[i + 1]) / UNIT + s.wide * (h2 / UNIT - s.target) ** 2):
                continue
            levels[i] = l
            down(i + 1, h2, q2)
            if short[0]:
                return

    down(0, 0, 0)
    if best[0] is None:
        return Found(s.roots(), False, seen[0], not short[0])
    return Found(best[0][1], True, seen[0], not short[0])


def least_cost_dominance(s: Scale) -> Found:
    """For each product keep the least local cost; drop what cannot beat the descent or reach the target.

    States stay in lexicographic order, so the first of equal ones has the least levels.
    """
    seed = descent(s)
    limit = s.key(seed.levels)[0] + 1e-8 if seed.feasible else np.inf
    rest, reach = [0] * (s.m + 1), [0.0] * (s.m + 1)  # least local cost and greatest entropy of the terms still to come
    for i in range(s.m - 1, -1, -1):
        rest[i], reach[i] = rest[i + 1] + min(s.q[i]), reach[i + 1] + max(s.h[i])
    size, h, q = np.ones(1), np.zeros(1, np.int64), np.zeros(1, np.int64)
    back: list[np.ndarray] = []
    visited = 0
    for i in range(s.m):
        n = len(s.vols[i])
        h2, q2 = np.add.outer(h, np.array(s.h[i], np.int64)).reshape(-1), np.add.outer(q, np.array(s.q[i], np.int64)).reshape(-1)
        visited += len(h2)
        over = np.maximum(0.0, h2 / UNIT - s.target)
        ok = ((q2 + rest[i + 1]) / UNIT + s.wide * over * over <= limit) & (h2 + reach[i + 1] >= s.target * UNIT - 1e6)
        at = np.flatnonzero(ok)
        h, q = h2[at], q2[at]
        if s.uniform:
            size = np.multiply.outer(size, np.array(s.vols[i], float)).reshape(-1)[at]
        same = size if s.uniform else h
        order = np.lexsort((q, same))
        new = np.ones(len(order), bool)
        new[1:] = same[order][1:] != same[order][:-1]
        kept = np.sort(order[new])
        size, h, q = size[kept] if s.uniform else size, h[kept], q[kept]
        back.append(at[kept])
        if not len(kept):
            return Found(s.roots(), False, visited)
    cost = s.rated(h, q)
    ok = size >= s.t if s.uniform else h / UNIT >= s.target - 1e-12
    if not ok.any():
        return Found(s.roots(), False, visited)
    k, levels = int(np.where(ok, cost, np.inf).argmin()), []
    for i in range(s.m - 1, -1, -1):
        k, l = divmod(int(back[i][k]), len(s.vols[i]))
        levels.append(l)
    return Found(tuple(reversed(levels)), True, visited)


# -- heuristic ------------------------------------------------------------------


def start(s: Scale, ceiling: bool = False) -> Found:
    """Least ancestor of each term that reaches an equal share of the target.

    ``ceiling`` rounds the share up to whole bits.
    """
    levels, short = [], 0
    if ceiling:
        bits = 0
        while s.m and 2 ** (bits * s.m) < s.t:
            bits += 1
    for p, e in zip(s.vols, s.ents, strict=True):
        if not s.uniform:
            hit = next((l for l, x in enumerate(e) if x >= s.mean - 1e-12), None)
        elif ceiling:
            hit = next((l for l, v in enumerate(p) if v >= 2**bits), None)
        else:
            hit = next((l for l, v in enumerate(p) if v**s.m >= s.t), None)
        short += hit is None
        levels.append(len(p) - 1 if hit is None else hit)
    return Found(tuple(levels), s.feasible(levels), 0, True, short)


def repaired(s: Scale, found: Found) -> Found:
    """Climb, one level at a time, the term whose climb costs least, until the target is met."""
    levels = list(found.levels)
    while not s.feasible(levels):
        moves = [tuple(levels[:i] + [levels[i] + 1] + levels[i + 1 :]) for i in range(s.m) if levels[i] < len(s.vols[i]) - 1]
        if not moves:
            return Found(tuple(levels), False, found.visited, True, found.saturated)
        levels = list(min(moves, key=s.key))
    return Found(tuple(levels), True, found.visited, True, found.saturated)


def picked_out(s: Scale, levels: list[int], moves: list[tuple[tuple[int, int], ...]], h: np.ndarray, q: np.ndarray, strict: bool) -> tuple | None:
    """Best feasible (key, moves) of candidates with sums ``h`` and ``q``; ``moves`` are (term, level) pairs.

    What is feasible beyond doubt needs no product; at the target products decide.
    """
    cost, goal = s.rated(h, q), s.target * UNIT
    sure, maybe = h > goal + 1e6, h > goal - 1e6
    limit = cost[sure].min() if sure.any() else np.inf
    best = None
    for k in np.flatnonzero(maybe & (cost <= limit)).tolist():
        if best and cost[k] > best[0][0]:
            continue
        own = list(levels)
        for i, l in moves[k] if isinstance(moves, list) else moves(k):
            own[i] = l
        key = (float(cost[k]), tuple(own))
        if (best is None or key < best[0]) and (sure[k] or s.feasible(own, strict)):
            best = (key, own)
    return best


def ball(s: Scale, delta: int, strict: bool = False) -> Found:
    """Best feasible vector at most ``delta`` steps from the start, all of them tried."""
    first = start(s)
    best = s.key(first.levels) if s.feasible(first.levels, strict) else None
    if delta == 0 or best and best[0] == 0:
        return Found(first.levels, best is not None, 1, True, first.saturated)
    own = list(first.levels)
    h0, q0 = s.sums(own)
    steps = [(i, l, abs(l - own[i])) for i in range(s.m) for l in range(max(0, own[i] - delta), min(len(s.vols[i]) - 1, own[i] + delta) + 1) if l != own[i]]
    term, to, w = (np.array(x, np.int64) for x in zip(*steps, strict=True)) if steps else (np.zeros(0, np.int64),) * 3
    dh = np.array([s.h[i][l] - s.h[i][own[i]] for i, l, _ in steps], np.int64)
    dq = np.array([s.q[i][l] - s.q[i][own[i]] for i, l, _ in steps], np.int64)
    visited, group = 1, np.arange(len(steps))[:, None]
    while len(group):
        visited += len(group)
        moves = lambda k, g=group: [(int(term[x]), int(to[x])) for x in g[k]]
        found = picked_out(s, own, moves, h0 + dh[group].sum(1), q0 + dq[group].sum(1), strict)
        if found and (best is None or found[0] < best):
            best = found[0]
        spent = w[group].sum(1)
        more = group[spent < delta]
        wider = [np.zeros((0, group.shape[1] + 1), np.int64)]
        for x in range(len(steps)):  # one more step of a later term
            fit = more[(term[more[:, -1]] < term[x]) & (w[more].sum(1) + w[x] <= delta)] if len(more) else more
            if len(fit):
                wider.append(np.column_stack([fit, np.full(len(fit), x)]))
        group = np.concatenate(wider)
    if best is None:
        return Found(first.levels, False, visited, True, first.saturated)
    return Found(best[1], True, visited, True, first.saturated)


def descent(s: Scale, rounds: int | None = None) -> Found:
    """Best single step, as long as it lowers the cost, at most m times."""
    first = start(s)
    levels, visited = list(first.levels), 0
    best = s.key(levels) if s.feasible(levels) else None
    h, q = s.sums(levels)
    for _ in range(s.m if rounds is None else rounds):
        if best and best[0] == 0:
            break
        moves = [((i, to),) for i in range(s.m) for to in (levels[i] - 1, levels[i] + 1) if 0 <= to < len(s.vols[i])]
        visited += len(moves)
        if not moves:
            break
        h2 = np.array([h + s.h[i][to] - s.h[i][levels[i]] for ((i, to),) in moves], np.int64)
        q2 = np.array([q + s.q[i][to] - s.q[i][levels[i]] for ((i, to),) in moves], np.int64)
        found = picked_out(s, levels, moves, h2, q2, False)
        if found is None or best is not None and found[0][0] >= best[0]:
            break
        best, levels = found
        h, q = s.sums(levels)
    return Found(tuple(levels), s.feasible(levels), visited, True, first.saturated)


def start_many(vols: np.ndarray, sizes: np.ndarray, t: np.ndarray) -> np.ndarray:
    """``start`` of many problems of m terms: levels [n, m] from volumes [n, m, l] (last ones repeated)."""
    m = vols.shape[1]
    with np.errstate(over="ignore"):
        hit = vols ** float(m) >= t[:, None, None]
    return np.where(hit.any(2), hit.argmax(2), sizes - 1)


@np.errstate(over="ignore")
def descent_many(vols: np.ndarray, sizes: np.ndarray, t: np.ndarray, alpha: np.ndarray, polish: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``descent`` of many problems of m terms at once: levels, feasible, visited, saturated.

    ``vols`` is [n, m, l] with the last volume of a path repeated, ``sizes`` the length
    of each path. For t up to 2**53 products are as exact as they need to be: a larger
    product is above t whatever its last digits. Without ``polish`` the start is returned.
    """
    n, m, _ = vols.shape
    e = bits_many(vols)
    target = bits_many(t)
    near, wide = (1 - alpha) / m, alpha / (m * m)
    bits = np.floor(e * UNIT + 0.5).astype(np.int64)
    off = np.floor(near[:, None, None] * (e - (target / m)[:, None, None]) ** 2 * UNIT + 0.5).astype(np.int64)
    levels = start_many(vols, sizes, t)
    take = lambda a, l: np.take_along_axis(a, l[:, :, None], 2)[:, :, 0]
    rated = lambda h, q, k: np.round(wide[k] * (h / UNIT - target[k]) ** 2 + q / UNIT, DIGITS)
    saturated = (take(vols, sizes - 1) ** float(m) < t[:, None]).sum(1)
    everyone = np.arange(n)
    reached = np.prod(take(vols, levels), 1) >= t
    cost = np.where(reached, rated(take(bits, levels).sum(1), take(off, levels).sum(1), everyone), np.inf)
    visited = np.zeros(n, np.int64)
    live = everyone[cost > 0] if polish else everyone[:0]
    for _ in range(m):
        if not len(live):
            break
        l, v, b, o = levels[live], vols[live], bits[live], off[live]
        now = take(v, l)
        ones = np.ones((len(live), 1))
        before = np.cumprod(np.concatenate([ones, now[:, :-1]], 1), 1)
        after = np.cumprod(np.concatenate([ones, now[:, :0:-1]], 1), 1)[:, ::-1]
        h, q = take(b, l), take(o, l)
        keys, open_ = [], []
        for step in (-1, 1):
            to = np.clip(l + step, 0, sizes[live] - 1)
            ok = (to != l) & (before * take(v, to) * after >= t[live, None])
            open_.append((to != l).sum(1))
            c = rated(h.sum(1)[:, None] - h + take(b, to), q.sum(1)[:, None] - q + take(o, to), (live, None))
            keys.append(np.where(ok, c, np.inf))
        visited[live] += open_[0] + open_[1]
        every = np.concatenate([keys[0], keys[1][:, ::-1]], 1)  # in the order of the level vectors
        k = every.argmin(1)
        least = every[np.arange(len(live)), k]
        better = least < cost[live]
        k, least, live = k[better], least[better], live[better]
        at, step = np.where(k < m, k, 2 * m - 1 - k), np.where(k < m, -1, 1)
        levels[live, at] += step
        cost[live] = least
        live = live[least > 0]
    return levels, np.prod(take(vols, levels), 1) >= t, visited, saturated


# -- many problems at once --------------------------------------------------------

#: Logarithms of small volumes, filled on first use.
_LOGS: list[np.ndarray] = []
SMALL = 1 << 16
#: States of a problem, on average, from which equal products are merged.
CROWD = 4


def bits_many(volumes: np.ndarray) -> np.ndarray:
    """``log2`` of whole numbers, equal to that of one number to the last digit."""
    if not _LOGS:
        _LOGS.append(np.array([0.0, *map(log2, range(1, SMALL))]))
    low = volumes < SMALL
    out = _LOGS[0][np.where(low, volumes, 0).astype(np.int64)]
    if not low.all():
        values, where = np.unique(volumes[~low], return_inverse=True)
        out[~low] = np.array([bits_of(v) for v in values.tolist()])[where]
    return out


class Ragged:
    """Problems laid end to end: volumes of all levels of all terms, levels of each term, terms of each problem (one at least)."""

    def __init__(self, vols: np.ndarray, sizes: np.ndarray, m: np.ndarray, t: np.ndarray, alpha: np.ndarray, ents: np.ndarray | None = None):
        self.vols, self.sizes, self.m, self.t, self.uniform = vols.astype(float), sizes, m, t, ents is None
        self.at, self.first = np.cumsum(sizes) - sizes, np.cumsum(m) - m  # first level of a term, first term of a problem
        self.begin = self.at[self.first]
        self.term = np.repeat(np.arange(len(sizes)), sizes)
        self.owner = np.repeat(np.arange(len(m)), m)
        self.prob = self.owner[self.term]
        self.level = np.arange(len(self.term)) - self.at[self.term]
        self.e = bits_many(vols) if ents is None else ents
        values, where = np.unique(t, return_inverse=True)
        self.target = np.array([log2(x) for x in values.tolist()])[where]
        self.mean, self.wide, near = self.target / m, alpha / (m * m), (1 - alpha) / m
        self.goal = self.target * UNIT
        self.h = np.floor(self.e * UNIT + 0.5).astype(np.int64)
        self.q = np.floor(near[self.prob] * (self.e - self.mean[self.prob]) ** 2 * UNIT + 0.5).astype(np.int64)
        same = self.vols if self.uniform else self.e
        self.repeats = np.zeros(len(same), bool)  # a level that is worth as much as the one below: the same cost, later in the order
        self.repeats[1:] = (self.level[1:] > 0) & (same[1:] == same[:-1])

    def rated(self, k, h, q):
        return np.round(self.wide[k] * (h / UNIT - self.target[k]) ** 2 + q / UNIT, DIGITS)

    def per_problem(self, x: np.ndarray) -> np.ndarray:
        return np.add.reduceat(x, self.first)

    def still(self, x: np.ndarray) -> np.ndarray:
        """Sum over the terms of the problem that come after each term."""
        upto = np.cumsum(x)
        return upto[self.first + self.m - 1][self.owner] - upto

    def starts(self) -> np.ndarray:
        """Level of each term at the start."""
        with np.errstate(over="ignore"):
            hit = self.vols ** self.m[self.prob].astype(float) >= self.t[self.prob] if self.uniform else self.e >= self.mean[self.prob] - 1e-12
        least = np.minimum.reduceat(np.where(hit, self.level, len(self.level)), self.at)
        return np.minimum(least, self.sizes - 1)

    def reached(self, levels: np.ndarray, h: np.ndarray) -> np.ndarray:
        """Problems that surely reach t by one level a term; ``h`` is their entropy in units."""
        with np.errstate(over="ignore"):
            return np.multiply.reduceat(self.vols[self.at + levels], self.first) >= self.t if self.uniform else h > self.goal + 1e6

    def descended(self) -> np.ndarray:
        """Cost of each problem after the best single steps from the start, at most m, as long as they lower it; infinite where none surely reaches t."""
        levels = self.starts()
        h, q = self.per_problem(self.h[self.at + levels]), self.per_problem(self.q[self.at + levels])
        best = np.where(self.reached(levels, h), self.rated(np.arange(len(self.m)), h, q), np.inf)
        sure = self.goal + np.where(self.uniform & (self.t <= 1 << 20), -1e6, 1e6)  # products are whole: next to such t there are none
        live = np.flatnonzero(best > 0)
        for _ in range(int(self.m.max())):
            if not len(live):
                break
            own = self.m[live]
            begin = np.cumsum(own) - own
            term = np.repeat(self.first[live] - begin, own) + np.arange(own.sum())
            k, now = self.owner[term], self.at[term] + levels[term]
            costs = []
            for step in (-1, 1):
                to = levels[term] + step
                fits = (to >= 0) & (to < self.sizes[term])
                to = np.where(fits, now + step, now)
                h2, q2 = h[k] - self.h[now] + self.h[to], q[k] - self.q[now] + self.q[to]
                costs.append(np.where(fits & (h2 > sure[k]), self.rated(k, h2, q2), np.inf))
            both = np.minimum(*costs)
            least = np.minimum.reduceat(both, begin)
            hit = np.flatnonzero((both == np.repeat(least, own)) & (both < best[k]))
            who, where = np.unique(k[hit], return_index=True)
            if not len(who):
                break
            x = hit[where]
            step = np.where(costs[0][x] <= costs[1][x], -1, 1)
            h[who] += self.h[now[x] + step] - self.h[now[x]]
            q[who] += self.q[now[x] + step] - self.q[now[x]]
            levels[term[x]] += step
            best[who] = both[x]
            live = who[best[who] > 0]
        return best

    def chosen(self, keep: np.ndarray, cut, value, done: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Levels, feasible and visited: states are extended by the levels ``keep``, a term of every problem at a time.

        ``cut(term, problem, size, h, q)`` says which states stay; of states with equal
        products the one of least local cost does; where ``done`` is given, the first one. They
        stay in the order of their level vectors, so that the first of equal ones has the least levels.
        States whose product reaches ``done`` take the first level of what follows. ``value`` rates whole texts.
        """
        n, index = len(self.m), np.flatnonzero(keep)
        many = np.bincount(self.term[index], minlength=len(self.sizes))
        from_ = np.cumsum(many) - many
        visited, best = np.zeros(n, np.int64), np.full(n, -1)
        prob, size, h, q = np.arange(n), np.ones(n), np.zeros(n, np.int64), np.zeros(n, np.int64)
        back: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        for i in range(int(self.m.max())):
            term = self.first[prob] + i
            wide = many[term] if done is None else np.where(size >= done[prob], np.minimum(many[term], 1), many[term])
            parent = np.repeat(np.arange(len(prob)), wide)
            item = index[np.repeat(from_[term] - (np.cumsum(wide) - wide), wide) + np.arange(len(parent))]
            prob = prob[parent]
            visited += np.bincount(prob, minlength=n)
            with np.errstate(over="ignore"):
                size = size[parent] * self.vols[item]
            h, q = h[parent] + self.h[item], q[parent] + self.q[item]
            live = np.flatnonzero(cut(self.first[prob] + i, prob, size, h, q))
            if len(live) > CROWD * max(1, len(np.unique(prob[live]))):
                same = size if self.uniform else h
                order = live[np.lexsort((same[live], prob[live]) if done is not None else (q[live], same[live], prob[live]))]
                new = np.ones(len(order), bool)
                new[1:] = (same[order][1:] != same[order][:-1]) | (prob[order][1:] != prob[order][:-1])
                live = np.sort(order[new])
            back.append((prob[live], parent[live], self.level[item[live]]))
            prob, size, h, q = prob[live], size[live], h[live], q[live]
            last = np.flatnonzero(self.m[prob] == i + 1)
            if len(last):
                mine = prob[last]
                cost = value(mine, size[last], h[last], q[last])
                begins = np.flatnonzero(np.r_[True, mine[1:] != mine[:-1]])
                lows = np.repeat(np.minimum.reduceat(cost, begins), np.diff(np.r_[begins, len(mine)]))
                hit = np.flatnonzero((cost == lows) & (cost < np.inf))
                who, where = np.unique(mine[hit], return_index=True)
                best[who] = last[hit[where]]
            more = np.flatnonzero(self.m[prob] > i + 1)
            back[-1] += (more,)
            prob, size, h, q = prob[more], size[more], h[more], q[more]
            if not len(more):
                break
        levels, place, ok = self.sizes - 1, best.copy(), best >= 0
        for i in range(len(back) - 1, -1, -1):
            mine = np.flatnonzero(ok & (self.m > i))
            _, parent, level, _ = back[i]
            levels[self.first[mine] + i] = level[place[mine]]
            place[mine] = back[i - 1][3][parent[place[mine]]] if i else 0
        return levels, ok, visited


def least_cost_many(r: Ragged) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``least_cost_dominance`` of many problems. What cannot beat the descent, or cannot reach the target, is dropped."""
    k = r.prob
    low_q, low_h, top_h = np.minimum.reduceat(r.q, r.at), np.minimum.reduceat(r.h, r.at), np.maximum.reduceat(r.h, r.at)
    limit = r.descended() + 1e-8
    rest_q, rest_h, reach = r.still(low_q), r.still(low_h), r.still(top_h)
    every_q, every_h = r.per_problem(low_q)[r.owner] - low_q, r.per_problem(low_h)[r.owner] - low_h
    over = np.maximum(0.0, (every_h[r.term] + r.h) / UNIT - r.target[k])
    keep = ((every_q[r.term] + r.q) / UNIT + r.wide[k] * over * over <= limit[k]) & ~r.repeats

    def cut(term, prob, size, h, q):
        over = np.maximum(0.0, (h + rest_h[term]) / UNIT - r.target[prob])
        return ((q + rest_q[term]) / UNIT + r.wide[prob] * over * over <= limit[prob]) & (h + reach[term] >= r.goal[prob] - 1e6)

    def value(prob, size, h, q):
        ok = size >= r.t[prob] if r.uniform else h / UNIT >= r.target[prob] - 1e-12
        return np.where(ok, r.rated(prob, h, q), np.inf)

    return r.chosen(keep, cut, value)


def least_domain_many(r: Ragged) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``least_domain_products`` of many problems: of the products that reach t only the least stays."""
    best = np.minimum.reduceat(np.where(r.vols >= r.t[r.prob], r.vols, np.inf), r.begin)
    keep = ~r.repeats & ((r.vols <= best[r.prob]) | (r.level == 0))

    def cut(term, prob, size, h, q):
        full = size >= r.t[prob]
        np.minimum.at(best, prob[full], size[full])
        return ~full | (size <= best[prob])

    return r.chosen(keep, cut, lambda prob, size, h, q: np.where(size >= r.t[prob], size, np.inf), r.t)


def ball_many(vols: np.ndarray, sizes: np.ndarray, t: np.ndarray, alpha: np.ndarray, delta: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``ball`` with one or two steps of many problems of m terms at once: levels, feasible, visited, saturated.

    ``vols`` is [n, m, l] as in ``descent_many``. Products within a millionth of t, in bits, are t itself for t up to 2**20.
    """
    n, m, _ = vols.shape
    target = bits_many(t)
    near, wide = (1 - alpha) / m, alpha / (m * m)
    e = bits_many(vols)
    bits = np.floor(e * UNIT + 0.5).astype(np.int64)
    off = np.floor(near[:, None, None] * (e - (target / m)[:, None, None]) ** 2 * UNIT + 0.5).astype(np.int64)
    levels = start_many(vols, sizes, t)
    take = lambda a, l: np.take_along_axis(a, l[:, :, None], 2)[:, :, 0]
    with np.errstate(over="ignore"):
        saturated = (take(vols, sizes - 1) ** float(m) < t[:, None]).sum(1)
    h, q = take(bits, levels), take(off, levels)
    h0, q0, goal = h.sum(1), q.sum(1), target * UNIT

    def rated(dh, dq, ok=True):
        over = tuple([slice(None)] + [None] * (dh.ndim - 1))
        cost = np.round(wide[over] * ((h0[over] + dh) / UNIT - target[over]) ** 2 + (q0[over] + dq) / UNIT, DIGITS)
        return np.where(ok & (h0[over] + dh > goal[over] - 1e6), cost, np.inf)

    steps = [s for k in range(1, delta + 1) for s in (-k, k)]
    fits, dh, dq = {}, {}, {}
    for s in steps:
        to = np.clip(levels + s, 0, sizes - 1)
        fits[s] = to - levels == s
        dh[s], dq[s] = take(bits, to) - h, take(off, to) - q
    place = np.arange(m)
    rank = lambda s: 2 * place + s + 2 if s < 0 else 2 * m + 1 + 2 * (m - 1 - place) + s - 1  # noqa: E731  # in the order of the level vectors
    stay, base = 2 * m, 4 * m + 2
    first = rated(np.zeros(n, np.int64), np.zeros(n, np.int64))
    best, code, move = first.copy(), np.full(n, stay * base + stay), np.full((n, 4), -1)
    visited = np.ones(n, np.int64)
    open_ = first > 0  # a start without cost is taken at once

    def offer(cost, codes, moves):
        """The best of the candidates of each problem: [n, c] costs, [c] codes and moves."""
        low = cost.min(1)
        tied = np.where(cost == low[:, None], codes, base * base)
        k = tied.argmin(1)
        better = open_ & (low < np.inf) & ((low < best) | (low == best) & (codes[k] < code))
        best[better], code[better], move[better] = low[better], codes[k][better], moves[k][better]

    for s in steps:
        offer(rated(dh[s], dq[s], fits[s]), rank(s) * base + stay, np.column_stack([place, np.full(m, s), np.full((m, 2), -1)]))
        visited[open_] += fits[s].sum(1)[open_]
    if delta > 1:
        for a in (-1, 1):
            for b in (-1, 1):
                for i in range(m - 1):
                    ok = fits[a][:, i, None] & fits[b][:, i + 1 :]
                    cost = rated(dh[a][:, i, None] + dh[b][:, i + 1 :], dq[a][:, i, None] + dq[b][:, i + 1 :], ok)
                    codes = rank(a)[i] * base + rank(b)[i + 1 :]
                    later = place[i + 1 :]
                    offer(cost, codes, np.column_stack([np.full(len(later), i), np.full(len(later), a), later, np.full(len(later), b)]))
                    visited[open_] += ok.sum(1)[open_]
    for i, s in ((0, 1), (2, 3)):
        mine = np.flatnonzero(move[:, i] >= 0)
        levels[mine, move[mine, i]] += move[mine, s]
    return levels, best < np.inf, visited, saturated


# -- measures of a search -------------------------------------------------------


def candidates_formula(m: int, delta: int) -> int:
    """Vectors in which up to ``delta`` different terms move by one level."""
    return sum(2**j * comb(m, j) for j in range(1, delta + 1))


def candidates_enumerated(m: int, delta: int) -> int:
    """Vectors at distance one to ``delta``, moves of more than one level included."""
    return sum(2**j * comb(m, j) * comb(delta, j) for j in range(1, delta + 1))


def largest_jump(s: Scale, levels) -> float:
    """Largest entropy step between neighbouring levels up to the chosen ones."""
    return max((e[k + 1] - e[k] for e, l in zip(s.ents, levels, strict=True) for k in range(l)), default=0.0)


ENGINES = {
    "min_domain_brute": least_domain_brute,
    "min_domain_dfs": least_domain_dfs,
    "min_domain_dp": least_domain_products,
    "min_cost_brute": least_cost_brute,
    "min_cost_dfs": least_cost_dfs,
    "min_cost_dominance": least_cost_dominance,
    "start": start,
    "start_ceiling": lambda s: start(s, ceiling=True),
    "start_repaired": lambda s: repaired(s, start(s)),
    "multistep_1": lambda s: ball(s, 1),
    "multistep_2": lambda s: ball(s, 2),
    "multistep_3": lambda s: ball(s, 3),
    "multistep_strict": lambda s: ball(s, 2, strict=True),
    "hillclimb": descent,
}


def solve(method: str, s: Scale, **options) -> Found:
    """``identity`` leaves the text as it is, which is what every method does up to t = 1."""
    if s.m == 0 or s.t <= 1:
        return Found((0,) * s.m, True)
    if method == "identity":
        return Found((0,) * s.m, False)
    return ENGINES[method](s, **options)
