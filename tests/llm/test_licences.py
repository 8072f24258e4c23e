import math
import random

import numpy as np

from obscura.llm import licences, notices


def corpus(n=200):
    r = random.Random(1)
    word = lambda: "".join(r.choice(["th", "er", "on", "the", "ing", "and", "of", "to"]) for _ in range(r.randrange(1, 4)))
    notes = [t[0] for t in licences.TEMPLATES.values()]
    rows = []
    for i in range(n):
        lines = [" ".join(word() for _ in range(r.randrange(3, 40))) + "." for _ in range(r.randrange(1, 6))]
        note = notes[i % len(notes)] if i % 3 == 0 else None
        rows.append((i, "\n".join([*lines, note] if note else lines), list(licences.TEMPLATES)[i % len(notes)] if note else ""))
    return rows


def test_notices_are_named_and_plain_text_is_not(spark):
    rows = corpus()
    rows += [(900, None, ""), (901, "\n \n", ""), (902, "words\nLicensed under the Qwertz License, version 4.", "")]
    df = spark.createDataFrame(rows, "doc_id long, text string, want string").selectExpr("*", "1 as families")
    model = licences.train(df)
    assert model.accuracy > 0.95
    got = {x["doc_id"]: x for x in licences.scan(df).collect()}
    wrong = [(d, w, got[d]["families"]) for d, _, w in rows if got[d]["families"] != w]
    assert not wrong
    assert all(got[d]["n_confirmed"] == 1 for d, _, w in rows if w)
    assert got[902]["n_unknown"] == 1
    assert [got[d]["n_paragraphs"] for d in (900, 901, 902)] == [0, 0, 1]
    assert licences.scan(df.limit(0)).count() == 0


def test_batches_do_not_mix_lines():
    model = licences.Classifier([t for _, t, _ in corpus(60)])
    import numpy as np

    lines = ["released under the", "MIT license", "all rights", "reserved", "Released under the MIT License."]
    w = [licences.words(x) for x in lines]
    ids = np.array([model.word.get(x, -1) for y in w for x in y])
    line = np.repeat(np.arange(5), [len(y) for y in w])
    best, top = model.classify(ids, line, 5)
    for k in range(5):
        alone, p = model.classify(np.array([model.word.get(x, -1) for x in w[k]]), np.zeros(len(w[k]), np.int64), 1)
        assert (alone[0], round(p[0], 5)) == (best[k], round(top[k], 5))
    assert model.classes[best[4]] == "MIT"


def model_of(n=120):
    return licences.Classifier([x for _, t, w in corpus(n) if not w for x in t.split("\n")])


def say(model, text):
    return licences.judged(model, [1], [text])[0]


def test_wrapped_notices_versions_and_left_out_families():
    model = model_of()
    assert model.error < 0.1
    r = random.Random(3)
    for family, texts in notices.TEMPLATES.items():
        for t in texts:
            if len(t) < 120 or family == "BSD-3-Clause":
                continue
            w = t.split()
            width = r.randrange(8, 12)
            block = "\n".join("# " + " ".join(w[i : i + width]) for i in range(0, len(w), width))
            got = say(model, f"ordinary words before it\n\n{block}\n\nand after it")
            assert got[1:6] == (3, 1, 0, 1, family), (family, got)
    for text, family in (
        ("SPDX-License-Identifier: MIT", "MIT"), ("// SPDX-License-Identifier: GPL-2.0", "GPL-2.0"), ("GNU GENERAL PUBLIC LICENSE Version 2", "GPL-2.0"),
        ("This work is licensed under a Creative Commons Attribution-NonCommercial-NoDerivatives 4.0 International License.", "CC-BY-NC-ND-4.0"),
    ):
        assert say(model, text)[5] == family
    assert say(model, "This program is licensed under the GNU General Public License, version 2.")[4:6] == (1, "GPL-2.0")
    assert not licences.confirmed(licences.words("This work is licensed under the GNU General Public License, version 2."), "GPL-3.0")
    left = [" ".join(x for x in t.split() if r.random() > 0.05) for t in notices.OTHERS[2 * len(notices.OTHERS) // 3 :] for _ in range(10)]
    named = [say(model, t)[2] for t in left]
    assert sum(named) <= 0.1 * len(left)


def test_probabilities_equal_a_dictionary_computation():
    model = model_of(60)
    numbers = {x: k for k, x in enumerate(model.word)}
    pairs = {int(k): len(numbers) + n for n, k in enumerate(model.pairs)}
    threes = {int(k): len(numbers) + len(pairs) + n for n, k in enumerate(model.threes)}
    for t in ["Released under the MIT License.", "all rights reserved here", "words of no kind", *[f for f in notices.OTHERS[:4]]]:
        w = [numbers.get(x, -1) for x in licences.words(t)]
        found = {x for x in w if x >= 0}
        two = [pairs.get(a * len(numbers) + b, -1) if a >= 0 and b >= 0 else -1 for a, b in zip(w, w[1:], strict=False)]
        found |= {x for x in two if x >= 0}
        found |= {threes[k] for a, c in zip(two, w[2:], strict=False) if a >= 0 and c >= 0 and (k := (a - len(numbers)) * len(numbers) + c) in threes}
        z = [float(model.bias[c]) + sum(float(model.weights[f, c]) for f in found) for c in range(len(model.classes))]
        e = [math.exp((x - max(z)) / model.temperature) for x in z]
        best, top = model.classify(np.array(w), np.zeros(len(w), np.int64), 1)
        assert abs(top[0] - max(e) / sum(e)) < 1e-3
        if max(e) / sum(e) >= model.least:
            assert best[0] == e.index(max(e))


def test_fit_equals_plain_gradient_descent():
    r = np.random.default_rng(3)
    model = model_of(40)
    model.classes, model.size = ["a", "b", "c"], 12
    y = r.integers(0, 3, 90)
    rows = [np.unique(np.concatenate([r.integers(0, 12, 3), [3 * c]])) for c in y]
    w, b = model._fit(rows, y, rounds=2000, ridge=1e-2)
    x = np.zeros((90, 12))
    for i, f in enumerate(rows):
        x[i, f] = 1
    v, c = np.zeros((12, 3)), np.zeros(3)
    for _ in range(20_000):
        z = x @ v + c
        e = np.exp(z - z.max(1, keepdims=True))
        e = (e / e.sum(1, keepdims=True) - np.eye(3)[y]) / 90
        v -= 0.5 * (x.T @ e + 1e-2 * v)
        c -= 0.5 * e.sum(0)
    soft = lambda z: np.exp(z) / np.exp(z).sum(1, keepdims=True)
    assert np.abs(soft(x @ w + b) - soft(x @ v + c)).max() < 0.02


def test_very_long_text():
    model = model_of(40)
    got = say(model, "word " * 300_000 + "\nReleased under the MIT License.\n" + "other words\n" * 20_000)
    assert got[1:6] == (1, 1, 0, 1, "MIT")
