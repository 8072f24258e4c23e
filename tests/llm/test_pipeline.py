import hashlib
import random
import re

from obscura import _tokenizer_assets
import sentencepiece

import corpus_pipeline
from obscura.llm import mixing, neardup, quality


def plain_counts(text):
    """The base counts of a text, word by word."""
    w = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    at = {}
    for i in range(len(w) - 7):
        at.setdefault(tuple(w[i : i + 8]), []).append(i)
    covered = {k for v in at.values() if len(v) > 1 for i in v for k in range(i, i + 8)}
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered)


def texts():
    r = random.Random(8)
    word = lambda: "".join(r.choice("abcdeé") for _ in range(r.randrange(1, 4)))
    out = [None, "", " \n\t", "a b c", "one " * 40, "x y z\nx y z\n\n \nx y z", "a\x0bb\x0cc\rd"]
    for _ in range(60):
        w = [word() for _ in range(r.randrange(1, 80))]
        if r.random() < 0.5:
            w += w[5:20] + [word()] + w[3:14] + w[3:14]
        out.append("".join(x + r.choice([" ", "\n", "  ", "\t", "# "]) for x in w))
    return out


def test_base_counts_equal_a_plain_loop(spark):
    every = texts()
    df = spark.createDataFrame(list(enumerate(every)), "doc_id long, text string").selectExpr("*", "1 as words", "2 as h1", "3 as row")
    got = {x["doc_id"]: tuple(x[1:6]) for x in quality.judge(df, df.where("false").select("doc_id")).collect()}
    assert got == {i: plain_counts(t or "") for i, t in enumerate(every)}
    assert quality.judge(df.limit(0), df.select("doc_id")).count() == 0


def test_trusted_likeness_decides(spark):
    r = random.Random(6)
    good = [(i, " ".join(f"good{r.randrange(17)}" for _ in range(40 + i)), "en", "src1", 0) for i in range(30)]
    bad = [(100 + i, " ".join(f"junk{r.randrange(17)}" for _ in range(40 + i)), "en", "src1", 0) for i in range(30)]
    df = spark.createDataFrame(good + bad, "doc_id long, text string, lang string, source string, n_chars long")
    labels = spark.createDataFrame([(i, 1, 0) for i in range(0, 30, 2)] + [(101, 0, 0), (103, 1, 1)], "doc_id long, quality int, toxic int")
    judged = {x["doc_id"]: x for x in quality.judge(df, quality.trusted_ids(labels), prior=200.0).collect()}
    assert all(judged[d]["kept"] for d in range(30))
    assert not any(x["kept"] for d, x in judged.items() if d >= 100)
    kept = quality.keep(df, quality.trusted_ids(labels), prior=200.0)
    assert kept.columns == df.columns
    assert {x["doc_id"] for x in kept.collect()} == {d for d, x in judged.items() if x["kept"]}


def test_stages_follow_each_other(spark, tmp_path):
    r = random.Random(3)
    rows = []
    for i in range(80):
        w = [f"w{r.randrange(300)}" for _ in range(r.randrange(5, 60))]
        rows.append((i, " ".join(w), r.choice(["en", "de"]), f"src{r.randrange(5)}", 0))
        if i % 5 == 0:
            rows.append((1000 + i, " ".join(w + ["tail"]), "en", "src0", 0))
            rows.append((2000 + i, rows[-1][1], "en", "src0", 0))
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    df.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, 1, 0) for i in range(0, 80, 3)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    got = sorted(tuple(x) for x in corpus_pipeline.run(spark, str(tmp_path)).collect())

    verdict = {x["doc_id"]: x["kept"] for x in quality.judge(df, quality.trusted_ids(spark.read.parquet(str(tmp_path / "labels.parquet")))).collect()}
    kept = [x for x in rows if verdict[x[0]]]
    sets = {d: {tuple(t.split()[k : k + 5]) for k in range(max(1, len(t.split()) - 4))} for d, t, *_ in kept}
    group = {d: d for d in sets}
    for a in sets:
        for b in sets:
            if a < b and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                low, high = sorted((group[a], group[b]))
                group = {k: low if g == high else g for k, g in group.items()}
    one = [x for x in kept if group[x[0]] == x[0]]
    assert sorted(x["doc_id"] for x in neardup.deduplicated(spark.createDataFrame(kept, df.schema)).collect()) == sorted(x[0] for x in one)
    lib = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    want = []
    for x in mixing.chosen(spark.createDataFrame(one, df.schema)).collect():
        text = next(t for d, t, *_ in one if d == x["doc_id"])
        ids = [*lib.encode(text), lib.eos_id()]
        want += [(x["doc_id"], len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(lib.decode(ids).encode()).hexdigest())] * x["times"]
    assert got == sorted(want)
