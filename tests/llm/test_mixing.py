import hashlib
import random
from collections import defaultdict

from obscura.llm import mixing


def fill(budget, children):
    """Shares of (supply, weight) children: raise the level until the budget is used."""
    got, left, open_ = {}, budget, dict(children)
    while open_:
        w = sum(x[1] for x in open_.values())
        full = {k: s for k, (s, v) in open_.items() if s * w <= left * v}
        if not full:
            return got | {k: left * v // w for k, (_, v) in open_.items()}
        for k, s in full.items():
            got[k] = s
            left -= s
            del open_[k]
    return got


def test_shares_and_prefixes_against_a_plain_loop(spark):
    r = random.Random(4)
    rows = [(i, " ".join("w" * r.randrange(1, 9)), r.choice(["en", "en", "de", "fr", None]), r.choice(["src0", "src1", "src2", "src5", "src7", None])) for i in range(400)]
    rows += [(7, "again here", "en", "src1"), (None, "lost id", "en", "src1"), (900, None, "de", "src2"), (901, "", "xx", "src99")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").selectExpr("*", "1 as domain", "2 as times", "3 as full")
    leaves = defaultdict(list)
    for d, t, lang, s in rows:
        dom = f"domain{int((s or 'src0')[3:]) % 4}"
        leaves[dom, lang or "", s or ""].append((d, len((t or "").split())))
    tokens = {k: sum(n for _, n in v) for k, v in leaves.items()}
    tokens = {k: n for k, n in tokens.items() if n}
    total = sum(tokens.values()) * 3 // 2
    sub = lambda *p: {k: n for k, n in tokens.items() if k[: len(p)] == p}
    want = defaultdict(int)
    doms = fill(total, {d: (2 * sum(sub(d).values()), mixing.DOMAIN_WEIGHTS.get(d, 1)) for d in {k[0] for k in tokens}})
    for d, b in doms.items():
        langs = fill(b, {g: (2 * sum(sub(d, g).values()), mixing.LANG_WEIGHTS.get(g, 1)) for g in {k[1] for k in sub(d)}})
        for g, c in langs.items():
            for s, e in fill(c, {k[2]: (2 * n, mixing.SOURCE_WEIGHTS.get(k[2], 1)) for k, n in sub(d, g).items()}).items():
                full, rest = divmod(e, tokens[d, g, s])
                key = lambda i, full=full: hashlib.md5(f"17:{full}:{'' if i is None else i}".encode()).hexdigest()
                own = defaultdict(list)
                for i, n in leaves[d, g, s]:
                    own[key(i)].append((i, n))
                run = 0
                for k in sorted(own):
                    for i, _ in own[k]:
                        times = full + (run < rest)
                        if times:
                            want[i, d, g, s, times] += 1
                    run += sum(n for _, n in own[k])
    got = defaultdict(int)
    for x in mixing.chosen(df, fraction=(3, 2)).collect():
        got[x["doc_id"], x["domain"], x["lang"], x["source"], x["times"]] += 1
    assert got == want
    mixed = mixing.mix(df, fraction=(3, 2))
    assert mixed.columns == df.columns
    assert mixed.count() == sum(k[4] * n for k, n in want.items())
    assert mixing.chosen(df.limit(0)).count() == 0


def test_a_shortage_stays_among_siblings_first():
    assert fill(100, {"a": (10, 1), "b": (200, 1), "c": (200, 2)}) == {"a": 10, "b": 30, "c": 60}
