"""Links of thousands of documents against an inverted index over all shingles, and rows that share an id."""

from collections import Counter, defaultdict

from obscura.llm import neardup

SF = "/root/testdata/sf0.1"


def test_links_of_thousands_of_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").limit(3000).cache()
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    sets, where = {}, defaultdict(list)
    for d, t in texts.items():
        w = t.encode().split()
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
        for s in sets[d]:
            where[s].append(d)
    want = Counter()
    for d, mine in sets.items():
        met = Counter(o for s in mine for o in where[s])
        want[d] = sum(5 * n >= 4 * (len(mine) + len(sets[o]) - n) for o, n in met.items() if o != d)
    got = {r["doc_id"]: r["n_links"] for r in neardup.classes(docs).collect()}
    assert got.keys() == texts.keys() and sum(want.values()) > 300
    assert all(got[d] <= want[d] for d in texts)
    assert sum(got.values()) >= 0.9999 * sum(want.values())


def test_two_texts_under_one_id_and_no_id(spark):
    a, b, c = ("one two three four five six seven", "ten of quite other words stand in this text", "a third text that is like none of those before")
    least = -(1 << 63)
    rows = [(4, a, 1), (4, b, 2), (4, a, 3), (None, c, 4), (least, b, 5), (least, c, 6), (7, a + " ", 7)]
    df = spark.createDataFrame(rows, "doc_id long, text string, size long")
    left = sorted((r["text"].strip() for r in neardup.deduplicated(df).collect()))
    assert left == sorted([a, b, c])
    assert neardup.classes(df).count() == len(rows)


def test_a_chain_of_many_blocks_is_one_class(spark, monkeypatch):
    monkeypatch.setattr(neardup, "BLOCK", 5)
    words = [f"w{k}" for k in range(400)]
    rows = [(k, " ".join(words[2 * k : 2 * k + 80])) for k in range(120)]  # each like its neighbours only
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in neardup.classes(df).collect()}
    near = lambda i, j: 5 * max(0, 76 - 2 * abs(i - j)) >= 4 * (76 + 2 * abs(i - j))
    assert got == {i: (0, sum(near(i, j) for j in range(120) if j != i)) for i in range(120)}


def test_very_long_text(spark):
    long = " ".join(f"x{k % 9973}" for k in range(300_000))
    df = spark.createDataFrame([(1, long), (2, long + " end"), (3, "short text of five words here")], "doc_id long, text string")
    assert sorted((r["doc_id"], r["class_id"], r["n_links"]) for r in neardup.classes(df).collect()) == [(1, 1, 1), (2, 1, 1), (3, 3, 0)]
