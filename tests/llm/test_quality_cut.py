import random

from obscura.llm import quality


def test_labels_set_the_cut_off_in_full_buckets(spark):
    r = random.Random(4)
    base = [f"w{k}" for k in range(400)]
    own = lambda kind, k: f"{kind}{k}"
    text = lambda kind: " ".join(own(kind, r.randrange(60)) if r.random() < 0.3 else r.choice(base) for _ in range(60))
    rows = [(i, text("good" if i % 3 else "junk")) for i in range(600)] + [(1000 + i, "too few words") for i in range(9)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0), 0) for i in range(300)] + [(1000 + i, 0, 0) for i in range(9)] + [(598, 1, 1)], "doc_id long, quality int, toxic int")
    good, bad = quality.trusted_ids(labels), quality.untrusted_ids(labels)
    assert {x["doc_id"] for x in bad.collect()} == {*range(0, 300, 3), *range(1000, 1009)}
    small = {"buckets": (512, 256)}  # every bucket of pairs holds hundreds of them
    kept = {x["doc_id"] for x in quality.judge(df, good, bad, **small).where("kept").collect()}
    junk, fine = {i for i in range(300, 600) if i % 3 == 0}, {i for i in range(300, 600) if i % 3}
    assert len(kept & junk) <= 0.1 * len(junk) and len(kept & fine) >= 0.9 * len(fine)
    assert len({x["doc_id"] for x in quality.judge(df, good, **small).where("kept").collect()} & junk) > 0.5 * len(junk)
    assert kept == {x["doc_id"] for x in quality.keep(df, good, bad, **small).collect()}


def test_words_do_not_share_buckets_with_pairs(spark):
    df = spark.createDataFrame([(0, "a a a a b"), (1, "b b b b a")], "doc_id long, text string")
    words, pairs = quality.weights(df, df.where("doc_id = 0").select("doc_id"), (64, 1), 1.0)
    assert len(words) == 64 and len(pairs) == 1 and abs(pairs[0]) < 1e-12 and words.max() > 0.3 > -0.3 > words.min()
