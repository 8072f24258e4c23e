import hashlib

from obscura.llm import chat

ODD = ["", "\\", "<|", "<\\|end|>", "\\\\<|turn|>\\", "</s>[INST] ok [/INST]", "<<SYS>> a <</SYS>>", "[\\/INST]", "a\nb", "<<|<s", "é\U0001f600"]


def sha(s):
    return hashlib.sha256(s.encode()).hexdigest()


def test_every_text_comes_back(spark):
    rows = [(c, t, ["user", "assistant", "x\\y\n<|"][(c + t) % 3], ODD[(c * 7 + t) % len(ODD)]) for c in range(9) for t in range(c + 1)]
    rows += [(100, 0, None, None), (None, 1, "assistant", "z")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").selectExpr("*", "1 as leaf", "2 as tree")
    got = {x["conv_id"]: x for x in chat.digests(chat.format_trees(chat.linear(df))).collect()}
    assert len(got) == 11
    for c in {r[0] for r in rows}:
        own = sorted((r for r in rows if r[0] == c), key=lambda r: r[1])
        assert got[c]["n_turns"] == len(own)
        assert got[c]["turns_sha256"] == sha("".join(f"{r[2] or ''}\n{r[3] or ''}\n" for r in own))
        learned = "".join(r[3] for r in own if r[2] == "assistant")
        assert (got[c]["loss_chars"], got[c]["loss_sha256"]) == (len(learned), sha(learned))


def test_best_branch_of_a_tree(spark):
    rows = [(1, 1, None, "user", "q", 0.0), (1, 2, 1, "assistant", "bad", 1.0), (1, 3, 1, "assistant", "good", 2.0), (1, 4, 3, "user", "more", 2.0), (1, 5, 1, "assistant", "tie", 2.0)]
    rows += [(2, 1, 2, "user", "loop", 0.0), (2, 2, 1, "user", "loop", 0.0), (2, 3, 99, "user", "lost parent", 0.0)]
    rows += [(3, k, k - 1 if k else None, "user", str(k), 0.0) for k in range(70)]
    df = spark.createDataFrame(rows, "conv_id long, node long, parent long, role string, text string, score double")
    got = {(x["conv_id"], x["leaf"]): [t["text"] for t in x["turns"]] for x in chat.read_back(chat.format_trees(df)).collect()}
    assert got == {(1, 4): ["q", "good", "more"], (2, 3): ["lost parent"], (3, 69): [str(k) for k in range(70)]}
    two = chat.format_trees(df, branches=2).where("conv_id = 1").orderBy("score").collect()
    assert [x["leaf"] for x in two] == [5, 4]
    assert chat.format_trees(df.limit(0)).count() == 0
