"""Scores against a dictionary computation, and tables whose columns have the names used inside."""

import math
import random
import struct
from collections import Counter

import numpy as np
import xxhash
from pyspark.sql import functions as F

from obscura.llm import quality

signed = lambda x: x - (1 << 64) if x >> 63 else x
word = lambda w: xxhash.xxh64_intdigest(w.encode(), seed=42)
pair = lambda a, b: xxhash.xxh64_intdigest(struct.pack("<Q", b), seed=xxhash.xxh64_intdigest(struct.pack("<Q", a), seed=42))


def grams(text):
    h = [word(w) for w in (text or "").split()]
    return [signed(x) for x in h], [signed(pair(a, b)) for a, b in zip(h, h[1:], strict=False)]


def brute(rows, trusted, buckets, prior):
    logs = []
    for k, size in enumerate(buckets):
        raw, target = Counter(), Counter()
        for i, t in rows:
            for g in grams(t)[k]:
                raw[g % size] += 1
                target[g % size] += i in trusted
        n, m = raw.total(), target.total()
        logs.append({b: round(math.log((target[b] * n / c + prior) / (m + prior)), 4) if m else 0.0 for b, c in raw.items()})
    out = []
    for _, t in rows:
        found = [logs[k][g % size] for k, size in enumerate(buckets) for g in grams(t)[k]]
        out.append(sum(found) / len(found) if found else 0.0)
    return out


def corpus(n):
    r = random.Random(9)
    return [(i, " ".join(f"{'ab'[i % 2] if r.random() < 0.4 else 'c'}{r.randrange(40)}" for _ in range(r.randrange(20, 60)))) for i in range(n)] + [(n, None), (n + 1, ""), (None, "c1 c2"), (3, "c1 a1")]


def test_scores_equal_a_dictionary_computation(spark):
    rows = corpus(120)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    trusted = set(range(0, 60, 2))
    ids = df.where("doc_id < 60 and doc_id % 2 = 0").select("doc_id").distinct()
    for buckets in ((64, 128), quality.BUCKETS):
        got = quality.judge(df, ids, buckets=buckets, prior=50.0, threshold=0.01).collect()
        want = brute(rows, trusted, buckets, 50.0)
        key = lambda x: (x[0] is None, x[0] or 0, x[1])
        assert [(a, b) for a, b in sorted(((x["doc_id"], round(x["score"], 6)) for x in got), key=key)] == sorted(((i, round(s, 6)) for (i, _), s in zip(rows, want, strict=True)), key=key)
        assert all(x["kept"] == (not x["base_failed"] and x["score"] >= 0.01) for x in got)


def test_columns_of_every_internal_name(spark):
    rows = corpus(60)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    names = "id bucket raw good part h h1 h2 h4 h8 words n place row target yes no cell kept score base_failed n_words".split()
    wide = df.selectExpr("*", *(f"{k} as {n}" for k, n in enumerate(names)))
    labels = spark.createDataFrame([(i, int(i % 2 == 0), 0) for i in range(40)], "doc_id long, quality int, toxic int")
    good, bad = quality.trusted_ids(labels), quality.untrusted_ids(labels)
    plain = lambda x: sorted(map(repr, x.collect()))
    assert plain(quality.judge(wide, good, bad)) == plain(quality.judge(df, good, bad))
    kept = quality.keep(wide, good, bad)
    assert kept.columns == wide.columns
    assert plain(kept.select("doc_id", "text")) == plain(quality.keep(df, good, bad))


def test_very_long_text_and_no_rows(spark):
    long = " ".join(f"w{k}" for k in range(200_000))
    df = spark.createDataFrame([(1, long), (2, "one " * 30)], "doc_id long, text string")
    got = {x["doc_id"]: x for x in quality.judge(df, df.where("doc_id = 1").select("doc_id")).collect()}
    assert got[1]["n_words"] == 200_000 and got[1]["n_repeat_words"] == 0 and not got[1]["base_failed"]
    assert got[2]["n_repeat_words"] == 30 and got[2]["base_failed"]
    assert quality.judge(df.limit(0), df.limit(0).select("doc_id")).count() == 0


def test_plans_hold_no_text_of_the_weights(spark):
    """The driver keeps the text of plans; 327,680 written weights made it outgrow its memory on check_h."""
    docs = spark.createDataFrame([(1, "a b c d"), (2, "a b x y")], "doc_id long, text string")
    scored = quality.judge(docs, docs.where("doc_id = 1").select("doc_id"), threshold=-0.1)
    spark.conf.unset("spark.sql.maxPlanStringLength")
    assert len(scored._jdf.queryExecution().toString()) < 200_000


def test_a_constant_is_its_values(spark):
    for n in (1, 63, 64, 65, 1000):
        values = np.arange(n) / 7 - 3
        row = spark.range(2).repartition(2).select(quality.constant(values).alias("v"), F.get(quality.constant(values), F.col("id").cast("int")).alias("x"))
        assert {(tuple(r["v"]), r["x"]) for r in row.collect()} == {(tuple(values), values[0]), (tuple(values), values[1] if n > 1 else None)}
