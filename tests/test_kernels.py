import random
from itertools import product
from math import log2

import numpy as np
import pytest

from obscura.operators import kernels as k


def instances(n, seed=1, most=4):
    r = random.Random(seed)
    for _ in range(n):
        vols = []
        for _ in range(r.randrange(1, most + 1)):
            p = [1]
            for _ in range(r.randrange(1, 5)):
                p.append(p[-1] * r.choice([1, 1, 2, 3, 5]))
            vols.append(p)
        yield k.Scale(vols, r.choice([1, 2, 3, 7, 16, 60, 500]), r.choice([0.0, 0.25, 0.5, 0.75, 1.0]))


def test_least_domain_engines_agree():
    for s in instances(300):
        want = k.least_domain_brute(s)
        for f in (k.least_domain_products, *(lambda s, c=c: k.least_domain_dfs(s, c) for c in ("none", "bound", "bound_stop", "full"))):
            got = f(s)
            assert (got.feasible, got.levels) == (want.feasible, want.levels), s


def test_least_cost_engines_agree():
    for s in instances(300, 2):
        want = k.least_cost_brute(s)
        for f in (k.least_cost_dominance, *(lambda s, c=c: k.least_cost_dfs(s, c) for c in ("none", "reached", "local", "both", "seeded", "full"))):
            got = f(s)
            assert (got.feasible, got.levels) == (want.feasible, want.levels), s


def test_cuts_never_visit_more():
    for s in instances(150, 3):
        d = [k.least_domain_dfs(s, c).visited for c in ("none", "bound", "bound_stop", "full")]
        assert d == sorted(d, reverse=True)
        c = {x: k.least_cost_dfs(s, x).visited for x in ("none", "reached", "local", "both")}
        assert c["both"] <= min(c["reached"], c["local"]) and max(c.values()) == c["none"]


def test_heuristic_guarantees():
    for s in instances(300, 4):
        first, best = k.start(s), k.least_cost_brute(s)
        if not first.feasible:
            continue
        assert not first.saturated or s.feasible(first.levels)
        costs = [s.key(k.ball(s, d).levels)[0] for d in (0, 1, 2, 3)]
        assert costs == sorted(costs, reverse=True)
        last = s.key(k.descent(s).levels)[0]
        assert best.feasible and s.key(best.levels)[0] <= last <= costs[0]
        if not first.saturated:
            assert costs[0] <= k.largest_jump(s, first.levels) ** 2 + 1e-9


def test_worked_examples():
    s = k.Scale([[1, 4, 32], [1, 2], [1, 2], [1, 2]], 32, 0.5)
    assert s.cost((1, 1, 1, 1)) == 0.09375 and s.cost((2, 0, 0, 0)) == 2.34375
    assert s.total((1, 1, 1, 1)) == 5.0 and s.size((1, 1, 1, 1)) == 32
    found = k.least_domain_products(s)
    assert found.levels == (1, 1, 1, 1) and k.least_cost_brute(s).levels == (1, 1, 1, 1)
    first = k.start(s)
    assert first.saturated == 3 and first.feasible
    short = k.Scale([[1, 4, 64], [1, 4, 40]], 10, 0.5)
    assert {k.solve(m, short).levels for m in k.ENGINES if "ceiling" not in m} == {(1, 1)}


def test_edges():
    assert not k.least_domain_products(k.Scale([[1, 2], [1, 2]], 10, 0.5)).feasible
    assert k.least_domain_products(k.Scale([[1, 1, 3], [1, 3, 3]], 3, 0.5)).levels == (0, 1)
    assert k.solve("min_cost_dominance", k.Scale([[1, 4]], 1, 0.5)).levels == (0,)
    assert k.solve("hillclimb", k.Scale([], 5, 0.5)).levels == ()
    with pytest.raises(ValueError):
        k.Scale([[1, 4]], 0, 0.5)
    short = k.Scale([[1, 2], [1, 2, 64]], 100, 0.5)
    assert k.start(short).saturated == 1 and k.repaired(short, k.start(short)).feasible


def test_ball_counts():
    assert (k.candidates_formula(3, 2), k.candidates_formula(4, 3)) == (18, 64)
    assert (k.candidates_enumerated(3, 2), k.candidates_enumerated(4, 3)) == (24, 128)
    wide = k.Scale([[1, 2, 4, 8, 16, 32, 64]] * 3, 512, 0.5)
    assert k.ball(wide, 2).visited in (1, 25)
    middle = k.Scale([[1, 3, 9, 27, 81, 243]] * 3, 500, 0.5)
    assert k.ball(middle, 2).visited == 25


def test_subset_products():
    for numbers, target in (([2, 3, 5, 7], 42), ([4, 6, 9], 36), ([5, 7], 6)):
        s = k.Scale([[1, a] for a in numbers], target, 0.5)
        found = k.least_domain_products(s)
        subsets = {1}
        for a in numbers:
            subsets |= {x * a for x in subsets}
        assert (found.feasible and s.size(found.levels) == target) == (target in subsets)


def test_entropy_is_additive():
    for s in instances(60, 5):
        levels = s.roots()
        n = s.size(levels)
        if n <= 5000:
            assert abs(s.total(levels) + sum(1 / n * log2(1 / n) for _ in range(n))) < 1e-9


def test_many_descents_equal_single_ones():
    for size in range(1, 8):
        some = [s for s in instances(900, 6, 7) if s.m == size and s.t > 1]
        width = max(len(p) for s in some for p in s.vols)
        vols = np.array([[p + [p[-1]] * (width - len(p)) for p in s.vols] for s in some], float)
        sizes = np.array([[len(p) for p in s.vols] for s in some])
        t, alpha = np.array([float(s.t) for s in some]), np.array([s.alpha for s in some])
        for polish, one in ((True, k.descent), (False, k.start)):
            levels, feasible, visited, saturated = k.descent_many(vols, sizes, t, alpha, polish)
            for i, s in enumerate(some):
                want = one(s)
                assert (tuple(levels[i].tolist()), bool(feasible[i]), int(visited[i]), int(saturated[i])) == (want.levels, want.feasible, want.visited, want.saturated)


def plain_brute(s, objective):
    best = None
    for levels in product(*(range(len(p)) for p in s.vols)):
        if s.feasible(levels):
            key = (s.size(levels), levels) if objective == "domain" else s.key(levels)
            best = min(best, key) if best else key
    return best[1] if best else s.roots()


def test_blocks_of_combinations_equal_one_by_one(monkeypatch):
    for block in (1, 7, 1 << 19):
        monkeypatch.setattr(k, "BLOCK", block)
        for s in instances(80, 8):
            assert k.least_domain_brute(s).levels == plain_brute(s, "domain")
            assert k.least_cost_brute(s).levels == plain_brute(s, "cost")
            assert k.least_cost_brute(s).visited == np.prod([len(p) for p in s.vols])


def test_a_node_limit_shows():
    s = k.Scale([[1, 2, 3, 5, 8]] * 12, 4096, 0.5)
    assert not k.least_domain_brute(s, 1000).exact and not k.least_cost_dfs(s, "both", 1000).exact and k.least_cost_dominance(s).exact


def test_ball_equals_all_vectors_at_its_distance():
    for s in instances(120, 9):
        if s.t <= 1:
            continue
        first = k.start(s).levels
        for delta in (1, 2, 3):
            near = [l for l in product(*(range(len(p)) for p in s.vols)) if sum(abs(a - b) for a, b in zip(l, first, strict=True)) <= delta and s.feasible(l)]
            found = k.ball(s, delta)
            assert found.feasible == bool(near)
            if near and s.key(first)[0]:
                assert found.levels == min(near, key=s.key)


def test_corpus_entropies():
    s = k.Scale([[1, 3, 9], [1, 2, 4]], 8, 0.5, [[0.0, 1.2, 2.5], [0.0, 0.7, 1.9]])
    want = min((l for l in product(range(3), range(3)) if s.feasible(l)), key=s.key)
    assert {f(s).levels for f in (k.least_cost_brute, k.least_cost_dominance, lambda s: k.least_cost_dfs(s, "full"))} == {want}


def batch_of(some):
    import pyarrow as pa

    return pa.RecordBatch.from_pydict({"vols": pa.array([s.vols for s in some], pa.list_(pa.list_(pa.int64()))), "ents": pa.array([s.ents for s in some], pa.list_(pa.list_(pa.float64()))), "t": [int(s.t) for s in some], "alpha": [s.alpha for s in some]})


def test_batches_equal_single_problems():
    from obscura.operators import search

    some = [*instances(1500, 11, 7), *instances(20, 12, 40)]
    for name in ("min_cost_dominance", "min_domain_dp", "multistep_1", "multistep_2", "hillclimb", "start"):
        levels, feasible, *_ = search._solved_many(batch_of(some), name, None)
        for s, l, ok in zip(some, levels.to_pylist(), feasible.to_pylist(), strict=True):
            want = k.solve(name, s)
            assert (tuple(l), ok) == (want.levels, want.feasible), (name, s)
    parts = [r.num_rows for r in search._parts(batch_of(some))]
    assert sum(parts) == len(some)


def test_batches_under_entropies_equal_single_problems():
    from random import Random

    from obscura.operators import search

    rng = Random(13)
    some = []
    for s in instances(800, 14, 6):
        ents = [sorted(round(rng.uniform(0, log2(v) if v > 1 else 0), 2) if i else 0.0 for i, v in enumerate(p)) for p in s.vols]
        some.append(k.Scale(s.vols, s.t, s.alpha, ents))
    levels, feasible, *_ = search._solved_many(batch_of(some), "min_cost_dominance", "ents")
    for s, l, ok in zip(some, levels.to_pylist(), feasible.to_pylist(), strict=True):
        want = k.solve("min_cost_dominance", s)
        assert (tuple(l), ok) == (want.levels, want.feasible)
