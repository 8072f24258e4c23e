"""Licence scans: a trained paragraph classifier whose findings templates confirm.

Paragraphs are runs of lines that are not blank. A multinomial logistic regression
over sparse word n-grams (one to three words) tells licence families and their
versions, licence-like text of no known family (``unknown``) and other text
(``none``) apart. It judges every line, since a notice may stand in any paragraph;
neighbouring lines of a paragraph that look like a licence, with at most ``GAP``
others between two of them, are one passage, which is judged anew as a whole, so that a
notice may be wrapped at any width. A line that templates confirm by itself names its
passage, and no passage has two such lines. A named family is confirmed if the
passage holds most of the word triples of one of its templates, one of the phrases
that mark the family and version, and none of the words that bar it.

The model is trained on the driver from variants and wrapped lines of the templates,
from sentences that name them, from licence-like sentences of other families and of
made-up names, and from at most ``SAMPLE_LINES`` lines of at most ``SAMPLE_DOCS``
documents, chosen by the hash of their id. A quarter of the examples is held out to
fit the temperature and to measure the calibration error; families that are no part
of the training set the least probability at which a family is named. All lines of
all documents are classified.

Defined results: a null text is empty and has no paragraph; lines without a word end
a paragraph and are none; repeated rows are scanned one by one; an empty table gives
an empty result; other columns are not looked at.
"""

from __future__ import annotations

import random
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from obscura.llm.common import batch, bounded_sample, text_or_empty
from obscura.llm.notices import FRAMES, MARKS, OTHERS, TEMPLATES, spdx

NONE, UNKNOWN = "none", "unknown"
#: Bounds of the sample that stands for text without licences in the training.
SAMPLE_DOCS = 300
SAMPLE_LINES = 4000
VARIANTS = 16
CONFIRM = 0.6
LEAST_PROBABILITY = 0.5
#: Other lines between two lines of one passage.
GAP = 2
#: Share of the sentences of families without a class that may be named wrongly.
MISNAMED = 0.05
_TABLE = bytes(b if chr(b).isalnum() or b > 127 or b == 10 else 32 for b in range(256))


def words(line: str | bytes) -> list[bytes]:
    return (line.encode() if isinstance(line, str) else line).lower().translate(_TABLE).split()


def triples(w: list[bytes]) -> set[tuple[bytes, ...]]:
    n = min(3, len(w))
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if n else set()


_KNOWN = {family: [triples(words(t)) for t in (*texts, spdx(family))] for family, texts in TEMPLATES.items()}


def held(w: list[bytes], family: str) -> float:
    """Largest share of a template's word triples that the passage holds."""
    mine = {n: {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} for n in (1, 2, 3)}
    return max(len(t & mine[len(next(iter(t)))]) / len(t) for t in _KNOWN[family])


def marked(w: list[bytes], family: str) -> bool:
    """Whether the passage holds a phrase that marks the family, and no word that bars it."""
    text = b" " + b" ".join(w) + b" "
    asked, barred = MARKS[family]
    found = any(f" {x} ".encode() in text for x in asked) or f" {' '.join(map(bytes.decode, words(family)))} ".encode() in text
    return found and not any(f" {x} ".encode() in text for x in barred)


def confirmed(w: list[bytes], family: str) -> bool:
    return marked(w, family) and held(w, family) >= CONFIRM


_TEXTS = {family: b" | ".join(b" ".join(words(t)) for t in texts) for family, texts in TEMPLATES.items()}


def lone(w: list[bytes], family: str) -> bool:
    """Whether no other family's templates hold these words in this order."""
    return not any(b" ".join(w) in text for f, text in _TEXTS.items() if f != family)


def wrapped(w: list[bytes], width: int) -> list[list[bytes]]:
    return [w[i : i + width] for i in range(0, len(w), width)]


class Classifier:
    """Vocabulary, weights, temperature and naming threshold.

    ``error`` is the expected calibration error over the held-out examples.
    """

    def __init__(self, lines: list[str], seed: int = 11) -> None:
        r = random.Random(seed)
        self.classes = [NONE, UNKNOWN, *TEMPLATES]
        examples: list[tuple[list[bytes], int]] = []
        plain: list[list[bytes]] = []
        for line in lines:
            w = words(line)
            sure = next((f for f in TEMPLATES if w and confirmed(w, f)), None)
            if sure:
                examples.append((w, self.classes.index(sure)))
            elif w and max(held(w, f) for f in TEMPLATES) < 0.3:
                plain.append(w)
                examples.append((w, 0))
        pool = [x for w in plain for x in w] or [b"word"]
        some = lambda n: [r.choice(pool) for _ in range(n)]
        for k, (family, texts) in enumerate(TEMPLATES.items()):
            for t in (*texts, spdx(family)):
                w = words(t)
                examples += [(w, k + 2)] * 4
                for _ in range(VARIANTS):
                    kept = [x for x in w if r.random() > 0.03 or not marked([y for y in w if y != x], family)]
                    examples.append((some(r.randrange(6)) + kept + some(r.randrange(6)), k + 2))
                for width in range(8, 16):
                    if len(w) > width:
                        examples += [(x, k + 2 if lone(x, family) else 1) for x in (*wrapped(w, width), *wrapped(w[r.randrange(1, width) :], width))]
        known = [words(t) for t in OTHERS[: len(OTHERS) // 3]]
        for n in range(40 * VARIANTS):
            name = " ".join(x.decode(errors="ignore") for x in some(r.randrange(1, 4)))
            w = known[n % len(known)] if n % 4 == 0 else words(r.choice(FRAMES).format(name, r.randrange(1, 9)))
            examples.append((some(r.randrange(4)) + w + some(r.randrange(4)), 1))
        for w in plain[: len(plain) // 2]:  # lines that share common words with the templates
            examples.append((w + r.sample([x for t in TEMPLATES.values() for x in words(t[0])], 2), 0))
        r.shuffle(examples)
        ordinary, own = set(pool), self._template_words()
        self.word = {x: k for k, x in enumerate(sorted({x for w, y in examples if y for x in w if x not in ordinary or x in own}))}
        v = len(self.word)
        seen: list[set[int]] = [set(), set()]
        for w, y in examples:
            if y:
                ids = [self.word.get(x, -1) for x in w]
                for a, b in zip(ids, ids[1:], strict=False):
                    if a >= 0 and b >= 0:
                        seen[0].add(a * v + b)
        self.pairs = np.array(sorted(seen[0]), np.int64)
        for w, y in examples:
            if y:
                ids = np.array([self.word.get(x, -1) for x in w], np.int64)
                seen[1].update(self._triple_keys(self._pair_ids(ids), ids)[0].tolist())
        self.threes = np.array(sorted(seen[1] - {-1}), np.int64)
        self.size = v + len(self.pairs) + len(self.threes)
        rows = [self.features(np.array([self.word.get(z, -1) for z in w], np.int64)) for w, _ in examples]
        y = np.array([c for _, c in examples])
        test = np.arange(len(y)) % 4 == 0
        self.weights, self.bias = self._fit([r for r, t in zip(rows, test, strict=True) if not t], y[~test])
        z = np.array([self.weights[r].sum(0) for r, t in zip(rows, test, strict=True) if t]) + self.bias
        self.temperature = min((0.25, 0.5, 0.75, 1.0, 1.5, 2.0, 3.0), key=lambda t: self._loss(z / t, y[test]))
        p = self._softmax(z / self.temperature)
        best = p.argmax(1)
        self.accuracy = float((best == y[test]).mean())
        bins = np.minimum((p.max(1) * 10).astype(int), 9)
        self.error = float(sum(abs((p.max(1)[bins == k] - (best == y[test])[bins == k]).sum()) for k in range(10)) / len(p))
        other = [words(t) for t in OTHERS[len(OTHERS) // 3 : 2 * len(OTHERS) // 3]]
        other = [some(r.randrange(4)) + [x for x in w if r.random() > 0.05] + some(r.randrange(4)) for w in other for _ in range(VARIANTS)]
        q = self._softmax(np.array([self.weights[self.features(np.array([self.word.get(x, -1) for x in w], np.int64))].sum(0) for w in other]) + self.bias)
        q = self._softmax(np.log(np.maximum(q, 1e-300)) / self.temperature)
        top = np.where(q.argmax(1) > 1, q.max(1), 0.0)
        self.least = float(min(0.97, max(LEAST_PROBABILITY, np.quantile(top, 1 - MISNAMED))))

    @staticmethod
    def _template_words() -> set[bytes]:
        return {x for t in TEMPLATES.values() for s in t for x in words(s)} | {x for f in (*FRAMES, *map(spdx, TEMPLATES), *OTHERS[: len(OTHERS) // 3]) for x in words(f)}

    def _pair_ids(self, ids: np.ndarray) -> np.ndarray:
        """For each place, the number of the pair that starts there, or -1."""
        out = np.full(len(ids), -1, np.int64)
        if len(ids) > 1 and len(self.pairs):
            key = ids[:-1] * len(self.word) + ids[1:]
            at = np.minimum(np.searchsorted(self.pairs, key), len(self.pairs) - 1)
            out[:-1] = np.where((ids[:-1] >= 0) & (ids[1:] >= 0) & (self.pairs[at] == key), at, -1)
        return out

    def _triple_keys(self, pairs: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Keys (or -1) of the triples, by the place where each starts."""
        if len(ids) < 3:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        ok = (pairs[:-2] >= 0) & (ids[2:] >= 0)
        return np.where(ok, pairs[:-2] * len(self.word) + ids[2:], -1), np.flatnonzero(ok)

    def placed(self, ids: np.ndarray, line: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(line, feature) of every n-gram that is known and lies within one line."""
        v = len(self.word)
        one = np.flatnonzero(ids >= 0)
        pairs = self._pair_ids(ids)
        if len(ids) > 1:
            pairs[:-1][line[:-1] != line[1:]] = -1
        two = np.flatnonzero(pairs >= 0)
        lines, found = [line[one], line[two]], [ids[one], v + pairs[two]]
        keys, at = self._triple_keys(pairs, ids)
        at = at[line[at] == line[at + 2]]
        if len(at) and len(self.threes):
            where = np.minimum(np.searchsorted(self.threes, keys[at]), len(self.threes) - 1)
            hit = self.threes[where] == keys[at]
            lines.append(line[at[hit]])
            found.append(v + len(self.pairs) + where[hit])
        return np.concatenate(lines), np.concatenate(found)

    def features(self, ids: np.ndarray) -> np.ndarray:
        return np.unique(self.placed(ids, np.zeros(len(ids), np.int64))[1])

    @staticmethod
    def _softmax(z: np.ndarray) -> np.ndarray:
        e = np.exp(z - z.max(1, keepdims=True))
        return e / e.sum(1, keepdims=True)

    def _loss(self, z: np.ndarray, y: np.ndarray) -> float:
        return -float(np.log(np.maximum(self._softmax(z)[np.arange(len(y)), y], 1e-12)).mean()) if len(y) else 0.0

    def _fit(self, rows: list[np.ndarray], y: np.ndarray, rounds: int = 250, rate: float = 0.05, ridge: float = 1e-4) -> tuple[np.ndarray, np.ndarray]:
        """Adam on the penalised mean log-loss of all examples, given as lists of their features."""
        c, n = len(self.classes), len(rows)
        target = np.eye(c, dtype=np.float32)[y]
        feature = np.concatenate(rows)
        example = np.repeat(np.arange(n), [len(r) for r in rows])
        full = np.flatnonzero(np.bincount(example, minlength=n))
        starts = np.searchsorted(example, full)
        order = np.argsort(feature, kind="stable")
        used, first = np.unique(feature[order], return_index=True)
        by_feature = example[order]
        w, b = np.zeros((self.size, c), np.float32), np.zeros(c, np.float32)
        m, s = [np.zeros_like(w), np.zeros_like(b)], [np.zeros_like(w), np.zeros_like(b)]
        z, slope = np.zeros((n, c), np.float32), np.zeros_like(w)
        for step in range(1, rounds + 1):
            z[full] = np.add.reduceat(w[feature], starts, axis=0)
            e = (self._softmax(z + b) - target) / n
            slope[used] = np.add.reduceat(e[by_feature], first, axis=0)
            for k, (p, g) in enumerate(((w, slope + ridge * w), (b, e.sum(0)))):
                m[k] = 0.9 * m[k] + 0.1 * g
                s[k] = 0.999 * s[k] + 0.001 * g * g
                p -= rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.999**step)) + 1e-8)
        return w, b

    def classify(self, ids: np.ndarray, line: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Class number and probability of each of ``n`` lines."""
        best, top = np.zeros(n, np.int64), np.zeros(n)
        base = self._softmax((self.bias / self.temperature)[None, :])[0]
        best[:], top[:] = 0, base[0]
        lines, found = self.placed(ids, line)
        if len(lines):
            both = np.unique(lines * self.size + found)
            lines, found = both // self.size, both % self.size
            starts = np.flatnonzero(np.concatenate([[True], lines[1:] != lines[:-1]]))
            for at in range(0, len(starts), 20_000):
                part = starts[at : at + 20_000]
                stop = starts[at + 20_000] if at + 20_000 < len(starts) else len(lines)
                z = np.add.reduceat(self.weights[found[part[0] : stop]], part - part[0], axis=0) + self.bias
                p = self._softmax(z / self.temperature)
                k = p.argmax(1)
                k = np.where((k > 1) & (p.max(1) < self.least), np.where(p[:, 0] < 0.5, 1, 0), k)
                best[lines[part]], top[lines[part]] = k, p[np.arange(len(k)), k]
        return best, top


def train(docs: DataFrame) -> Classifier:
    rows = docs.select("doc_id", text_or_empty().alias("text"))
    return Classifier([x for t in bounded_sample(rows, "doc_id", "text", SAMPLE_DOCS) for x in t.split("\n") if x][:SAMPLE_LINES])


def passages(best: np.ndarray, run: np.ndarray, alone: np.ndarray) -> list[tuple[int, int]]:
    """[from, to) of the lines of each passage.

    ``best`` is the class of each line, ``run`` the paragraph it stands in, ``alone``
    whether templates confirm it by itself; no passage has two such lines.
    """
    out: list[tuple[int, int]] = []
    full = False
    for k in np.flatnonzero(best > 0).tolist():
        a, b = out[-1] if out else (-9, -9)
        if k - b <= GAP and run[k] == run[b - 1] and not (full and alone[k]):
            out[-1] = (a, k + 1)
            full = full or alone[k]
        else:
            out.append((k, k + 1))
            full = alone[k]
    return out


def scan(docs: DataFrame) -> DataFrame:
    """doc_id, n_paragraphs, n_licences, n_unknown, n_confirmed, families and confidence of every document.

    Licences and unknown ones are counted by passages.
    """
    model = train(docs)
    fields = "doc_id bigint, n_paragraphs bigint, n_licences bigint, n_unknown bigint, n_confirmed bigint, families string, confidence double"
    kinds = {"bigint": pa.int64(), "string": pa.string(), "double": pa.float64()}
    schema = pa.schema([(n, kinds[t]) for n, t in (f.split() for f in fields.split(", "))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            yield batch(dict(zip(schema.names, map(list, zip(*judged(model, rows.column("doc_id").to_pylist(), rows.column("text").to_pylist()), strict=True)), strict=True)), schema)

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(run, fields)


def judged(model: Classifier, doc_ids: list[int | None], texts: list[str]) -> list[tuple]:
    """A row of ``scan`` for each text."""
    flat: list[bytes] = []
    sizes: list[int] = []
    runs: list[int] = []  # the paragraph of each line, counted over all texts
    ends: list[int] = []
    paragraphs: list[int] = []
    for text in texts:
        blank, before = True, runs[-1] if runs else -1
        for part in text.encode().lower().translate(_TABLE).split(b"\n"):
            found = part.split()
            if found:
                flat += found
                sizes.append(len(found))
                runs.append((runs[-1] if runs else -1) + blank)
            blank = not found
        ends.append(len(sizes))
        paragraphs.append((runs[-1] if runs else -1) - before)
    stops = np.cumsum(sizes).astype(np.int64)
    line = lambda a, b: flat[stops[a] - sizes[a] : stops[b - 1]]
    ids = np.array(list(map(model.word.get, flat, repeat(-1))), np.int64)
    best, top = model.classify(ids, np.repeat(np.arange(len(sizes)), sizes), len(sizes))
    alone = np.zeros(len(sizes), bool)
    for k in np.flatnonzero(best > 1).tolist():
        alone[k] = confirmed(line(k, k + 1), model.classes[best[k]])
    found = passages(best, np.array(runs, np.int64), alone)
    head = [next((i for i in range(a, b) if alone[i]), a) for a, b in found]
    sure = [bool(alone[i]) for i in head]
    kind, chance = [int(best[i]) for i in head], [float(top[i]) for i in head]
    wide = [n for n, (a, b) in enumerate(found) if b - a > 1 and not sure[n]]
    if wide:
        part = [np.arange(stops[found[n][0]] - sizes[found[n][0]], stops[found[n][1] - 1]) for n in wide]
        whole, p = model.classify(ids[np.concatenate(part)], np.repeat(np.arange(len(wide)), [len(x) for x in part]), len(wide))
        for n, k, q in zip(wide, whole.tolist(), p.tolist(), strict=True):
            a, b = found[n]
            kind[n], chance[n] = (k, q) if k else max((int(best[i]), float(top[i])) for i in range(a, b))
    for n, (a, b) in enumerate(found):
        if kind[n] > 1 and not sure[n]:
            sure[n] = confirmed(line(a, b), model.classes[kind[n]])
    out, at = [], 0
    for doc_id, end, count in zip(doc_ids, ends, paragraphs, strict=True):
        mine = []
        while at < len(found) and found[at][0] < end:
            mine.append(at)
            at += 1
        named = [n for n in mine if kind[n] > 1]
        families = ",".join(sorted({model.classes[kind[n]] for n in named}))
        out.append((doc_id, count, len(named), len(mine) - len(named), sum(sure[n] for n in named), families, round(max((chance[n] for n in named), default=0.0), 4)))
    return out
