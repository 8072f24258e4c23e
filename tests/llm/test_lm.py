import math
import random
from collections import Counter

import numpy as np
import pytest

from obscura.llm import lm


def plain(rows, order):
    """Counts and estimates by dictionaries."""
    docs = [(d, [*(t or "").encode().lower().split(), lm.END]) for d, t in rows]
    n = [Counter() for _ in range(order)]
    for d, w in docs:
        if not lm.held_out(d):
            for k in range(order):
                pad = [lm.END] * k + w
                for i in range(len(w)):
                    n[k][tuple(pad[i : i + k + 1])] += 1
    total, v = sum(n[0].values()), len(n[0])
    ends = n[0][(lm.END,)]

    def tokens(w):
        for i in range(len(w)):
            f, bucket = [], 0
            for k in range(order):
                pad = [lm.END] * k + w
                gram = tuple(pad[i : i + k + 1])
                ctx = total if not k else ends if i == 0 else n[k - 1][tuple(([lm.END] * (k - 1) + w)[i - 1 : i - 1 + k])]
                f.append(n[k][gram] / ctx if ctx else 0.0)
                if k and ctx:
                    bucket = 1 + (k - 1) * lm.TOP_BUCKET + min(int(math.log2(ctx)), lm.TOP_BUCKET - 1)
            yield n[0][(w[i],)], f, bucket

    return docs, total, v, tokens


@pytest.mark.parametrize(("order", "fan"), [(1, 13), (2, 13), (3, 13), (2, 2), (3, 1)])
def test_scores_against_dictionaries(spark, order, fan, monkeypatch):
    monkeypatch.setattr(lm, "FAN_BITS", fan)
    monkeypatch.setattr(lm, "CHUNK", 700)
    r = random.Random(order)
    vocab = ["The", "the", "cat", "DOG", "é", "É", "x.", "sat", "on"] + [f"w{i}" for i in range(30)]
    rows = [(i, " \t\n".join(r.choices(vocab, [9, 9, 5, 4, 3, 3, 2, 5, 5] + [1] * 30, k=r.randrange(0, 40)))) for i in range(150)]
    rows += [(3, rows[3][1]), (None, "lost Id"), (999, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as chunk", "2 as held").repartition(3)
    monkeypatch.setattr(lm, "RANGE_KEYS", 500)
    model, parts, answers = lm.train(df, order)
    docs, total, v, tokens = plain(rows, order)
    assert (model.n_train, model.v) == (total, v)
    cells = np.array([[b, 1, *f] for d, w in docs if lm.held_out(d) for _, f, b in tokens(w)], float)
    exact = lm.learn(cells, order, 1 / (v + 1))
    for b, w in exact.items():
        assert np.abs(model.weights[b] - w).max() < 0.02
    want = {}
    for d, w in docs:
        c = [(n, f, b) for n, f, b in tokens(w)]
        base = sum(math.log10((n + 0.1) / (total + 0.1 * (v + 1))) for n, _, _ in c)
        full = sum(math.log10(model.weights[b][0] / (v + 1) + sum(x * y for x, y in zip(model.weights[b][1:], f, strict=True))) for _, f, b in c)
        want.setdefault(d, []).append((lm.held_out(d), len(w), sum(n > 0 for n, _, _ in c), total, round(base, 7), round(full, 7)))
    got = {}
    for x in lm.score(model, parts, answers).collect():
        got.setdefault(x["doc_id"], []).append((*x[1:5], round(x["base_score"], 7), round(x["score"], 7)))
    assert {k: sorted(x) for k, x in got.items()} == {k: sorted(x) for k, x in want.items()}


def test_no_rows_and_no_training(spark):
    df = spark.createDataFrame([(None, "a b")], "doc_id long, text string")
    assert lm.score_all(df.limit(0)).count() == 0
    x = lm.score_all(df).first()
    assert x["held_out"] and x["train_tokens"] == 0 and x["n_known"] == 0 and x["score"] <= 0


def test_keys_and_counts_round_trip():
    r = np.random.default_rng(1)
    for top in (1, 300, 2**56):
        k = np.unique(r.integers(0, top, 500, dtype=np.uint64))
        assert (lm.unpack_keys(lm.pack_keys(k)) == k).all()
        c = r.integers(0, min(top, 2**40), 500)
        assert (lm.unpack_counts(lm.pack_counts(c)) == c).all()
