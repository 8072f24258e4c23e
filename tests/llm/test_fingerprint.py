import hashlib
import random

from obscura.llm import fingerprint


def test_canonical_folds_case_space_and_form():
    assert fingerprint.canonical(" A  b\n\tC ") == "a b c"
    assert fingerprint.canonical("Straße ﬁ") == fingerprint.canonical("STRASSE FI")
    assert fingerprint.canonical("é") == fingerprint.canonical("É")


def test_edited_texts_against_a_plain_loop(spark):
    r = random.Random(2)
    rows = [(i * r.randrange(1, 50) + 1000 * (i % 3), "".join(r.choice("ab \né") for _ in range(r.randrange(12)))) for i in range(120)]
    rows += [(7_000_000_000, None), (None, "nobody"), (5, "same"), (5, "same"), (-3, "x" * 20000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as bucket", "'k' as key").repartition(5)
    order = sorted(((-(2**63) if d is None else d, d, t or "") for d, t in rows), key=lambda x: (x[0], x[2]), reverse=True)
    want = []
    for k, (_, d, t) in enumerate(order):
        follow = order[(k + 1) % len(order)][2]
        n = len(t)
        e = t[: n - n // 2] + follow[: n // 2]
        f = [fingerprint.digest(fingerprint.canonical(x)) for x in (t, e, follow)]
        want.append((d, n, hashlib.sha256(e.encode()).hexdigest(), f[0], f[1], float(f[0] == f[1]), float(f[0] == f[2])))
    got = [tuple(x) for x in fingerprint.compare_edited(df).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    assert fingerprint.compare_edited(df.limit(0)).count() == 0


def test_groups_have_a_least_id(spark):
    df = spark.createDataFrame([(3, "A b"), (1, "a  B "), (2, "c"), (4, None), (5, "")], "doc_id long, text string")
    got = {x["doc_id"]: (x["group"], x["copies"]) for x in fingerprint.groups(df).collect()}
    assert got == {3: (1, 2), 1: (1, 2), 2: (2, 1), 4: (4, 2), 5: (4, 2)}
