import random

import numpy as np
import pytest

from obscura.llm import neardup


def shingle_set(text):
    w = (text or "").split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def brute(rows):
    sets = [shingle_set(t) for _, t in rows]
    near = [[j for j in range(len(rows)) if j != i and sets[i] and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j])] for i in range(len(rows))]
    out = []
    for i in range(len(rows)):
        seen, todo = {i}, [i]
        while todo:
            for j in near[todo.pop()]:
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        out.append((rows[i][0], min(rows[k][0] for k in seen), len(near[i])))
    return sorted(out)


def corpus(seed):
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(3))
    rows = []
    for g in range(25):
        base = [word() for _ in range(r.choice([3, 5, 12, 60, 200]))]
        for _ in range(r.choice([1, 1, 2, 5, 14])):
            own = list(base)
            for _ in range(r.choice([0, 0, 1, 1, 2, 4])):
                own[r.randrange(len(own))] = word()
            rows.append((len(rows) * 7, " ".join(own)))
    shared = [word() for _ in range(60)]
    rows += [(1000 + i, " ".join(shared + [word() for _ in range(40 + 5 * i)])) for i in range(12)]
    return rows + [(5000, None), (5001, ""), (5002, " \n")]


@pytest.mark.parametrize("block", [2000, 4])
def test_classes_and_links_equal_brute_force(spark, block, monkeypatch):
    monkeypatch.setattr(neardup, "BLOCK", block)
    rows = corpus(3)
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as digest", "2 as key").repartition(3)
    got = sorted((x["doc_id"], x["class_id"], x["n_links"]) for x in neardup.classes(df).collect())
    assert got == brute(rows)
    left = neardup.deduplicated(df)
    assert left.columns == df.columns
    assert sorted(x["doc_id"] for x in left.collect()) == sorted({c for _, c, _ in got})


def test_odd_rows(spark):
    t = "one two three four five six seven"
    df = spark.createDataFrame([(None, t), (4, t), (4, t), (4, "other words"), (9, None)], "doc_id long, text string")
    got = sorted(((x["doc_id"] is None, x["doc_id"], x["class_id"], x["n_links"]) for x in neardup.classes(df).collect()), key=str)
    assert sum(x[3] == 2 for x in got) == 3 and len(got) == 5
    assert neardup.classes(df.limit(0)).count() == 0
    assert neardup.deduplicated(df).count() == 3


def test_pruning_keeps_what_may_reach_the_threshold():
    need = neardup.least_matches()
    assert all(m < 0.8 * n for n, m in need.items())
    assert need[neardup.HASHES] > 0.5 * neardup.HASHES


def test_overlap_by_matrices_equals_sets():
    r = np.random.default_rng(0)
    sets = [np.unique(r.integers(0, 3000, 400).astype(np.uint64)) for _ in range(40)]
    x, y = np.triu_indices(40, 1)
    assert (neardup.overlap(sets, x, y) == [len(np.intersect1d(sets[a], sets[b])) for a, b in zip(x, y, strict=True)]).all()
