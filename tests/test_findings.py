"""What a reviewer found on odd inputs and larger tables."""

import duckdb
import pytest

import __spark_entry__ as entry
from obscura import registry

SF = "/root/testdata/sf0.001"
entry._load()


def twin(name, views: dict[str, str]) -> list:
    c = duckdb.connect()
    for view, path in views.items():
        c.sql(f"create view {view} as select * from '{path}'")
    return sorted(c.sql(registry.ORACLES[name]).fetchall(), key=repr)


def saved(spark, rows, schema: str, folder, name: str) -> str:
    spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{folder}/{name}.parquet")
    return f"{folder}/{name}.parquet/*.parquet"


@pytest.mark.parametrize("name", ["sensitive_patterns", "filter_pii_docs"])
def test_words_end_at_letters_of_other_scripts(spark, tmp_path, name):
    held = ["éABCDEFGHIJKLMNOPQ x", "ABCDEFGHIJKLMNOPQü", "é1.2.3.4", "1.2.3.4ж", "xABCDEFGHIJKLMNOPQ", "_1.2.3.4", "1.2.3.4a", "ABCDEFGHIJKLMNOPQ", "1.2.3.4.5.6.7.8", None, ""]
    at = saved(spark, [(k, t, "fr", "s", 1) for k, t in enumerate(held)], "doc_id long, text string, lang string, source string, n_chars long", tmp_path, "documents")
    got = registry.QUERIES[name](entry._ready(spark), str(tmp_path)).collect()
    want = twin(name, {"documents": at})
    assert sorted((tuple(r) for r in got), key=repr) == want and len(want) > 5


@pytest.mark.parametrize("name", ["stream_vocabulary", "stream_sanitize"])
def test_streams_read_tables_of_several_files(spark, tmp_path, name):
    sf = "/root/testdata/sf0.001"
    spark.read.parquet(f"{sf}/conversations.parquet").repartition(3).write.parquet(f"{tmp_path}/conversations.parquet")
    (tmp_path / "documents.parquet").symlink_to(f"{sf}/documents.parquet")
    df = registry.QUERIES[name](entry._ready(spark), str(tmp_path))
    views = {"conversations": f"{sf}/conversations.parquet", "documents": f"{sf}/documents.parquet"}
    c = duckdb.connect()
    for view, path in views.items():
        c.sql(f"create view {view} as select * from '{path}'")
    want = c.sql(registry.ORACLES[name]).select(*df.columns).fetchall()
    assert sorted(map(tuple, df.collect()), key=repr) == sorted(want, key=repr)


@pytest.mark.parametrize("name", ["domain_size", "cost_gap", "bound_certificate"])
def test_solved_sentences_do_not_meet_their_problems_again(spark, name):
    from obscura.plans import chooser

    plan = chooser.physical(registry.QUERIES[name](entry._ready(spark), SF))
    assert plan.count("Join ") <= 6 and "SortMergeJoin [doc_id" not in plan


def test_volume_paths_are_those_of_the_tree(spark):
    from obscura.operators import lexicon

    words = [("a", "en", 3), ("ab", "en", 1), ("abc", "en", 2), ("abcdefgh", "en", 5), ("abcdefxy", "en", 1), ("xy", "de", 1), ("été", "fr", 7), ("éta", "fr", 1)]
    sense = spark.createDataFrame(words, "word string, lang string, n long")
    want = {(r["term"], r["lang"]): [(p["volume"], round(p["entropy"], 9)) for p in r["path"]] for r in lexicon.paths(sense).collect()}
    got = {(r["word"], r["lang"]): [(v, round(e, 9)) for v, e in zip(r["volume"], r["entropy"], strict=True)] for r in lexicon.volume_paths(sense).collect()}
    assert got == want


@pytest.mark.parametrize("name", ["candidate_counts", "datasource_tree", "join_cross_levels", "worked_examples"])
def test_queries_read_a_given_table(spark, name):
    df = registry.QUERIES[name](entry._ready(spark), SF)
    assert df.inputFiles()
    c = duckdb.connect()
    for view in ("part", "customer", "nation", "region", "lineitem"):
        c.sql(f"create view {view} as select * from '{SF}/{view}.parquet'")
    want = c.sql(registry.ORACLES[name]).select(*df.columns).fetchall()
    assert sorted(map(tuple, df.collect()), key=repr) == sorted(want, key=repr)


def test_chunked_problems_equal_joined_ones(spark):
    """Words looked up once a chunk give what a join of every occurrence gives, listed or packed."""
    import pyarrow as pa

    from obscura.operators import lexicon, search, texts

    docs = spark.createDataFrame(
        [(1, "de", "Ein Haus. ein   Baum\n\n.. Haus haus am See"), (2, None, "a b a c. !!. zebra zoo zoo"), (3, "en", ""), (4, "en", None), (5, "en", "see the zebra. " * 40)] + [(k, "fr", f"mot{'abcdefg'[k % 7]} rare{'x' * k}") for k in range(6, 30)],
        "doc_id bigint, lang string, text string",
    )
    voc = lexicon.vocabulary(docs)
    want = texts.problems(texts.content_terms(texts.tokens(texts.segments(docs)), voc, 3), lexicon.volume_paths(lexicon.first_sense(voc)))
    words, units = texts.coded(docs.repartition(3), "sentence")
    assert {(r["word"], r["lang"], r["n"]) for r in lexicon.counted(words).collect()} == {(r["word"], r["lang"], r["n"]) for r in voc.collect()}
    paths = lexicon.volume_paths(lexicon.first_sense(voc)).join(lexicon.frequent(voc, 3), "word", "left_anti")
    got = texts.looked_up(words, units, paths)
    key = lambda r: (r["doc_id"], r["seg_no"])
    a, b = sorted(want.collect(), key=key), sorted(got.select(want.columns).collect(), key=key)
    assert len(a) > 25 and a == b
    tight = sorted(texts.looked_up(words, units, paths, ("ents",), packed=True).collect(), key=key)
    rows = pa.RecordBatch.from_pydict({"m": pa.array([r["m"] for r in tight], pa.int32()), "vols": pa.array([bytes(r["vols"]) for r in tight], pa.binary()), "ents": pa.array([bytes(r["ents"]) for r in tight], pa.binary())})
    assert search._lists(rows, "vols") == [r["vols"] for r in a] and search._lists(rows.slice(3), "ents") == [r["ents"] for r in a][3:]


def test_chunks_cut_anywhere_hold_the_same_words(monkeypatch):
    from collections import Counter

    import pyarrow as pa

    from obscura.operators import texts

    units = [["a", "b", "a"], [], ["c"], ["b"] * 9, ["d", "c"]] * 3
    rows = pa.RecordBatch.from_pydict({"part": pa.array([2] * 15, pa.int32()), "doc_id": pa.array(range(15), pa.int64()), "lang": ["en", None, "de"] * 5, "seg_no": pa.array([0] * 15, pa.int32()), "words": pa.array([" ".join(u) or None for u in units])})
    for most in (1, 2, 5, 1000):
        monkeypatch.setattr(texts, "CHUNK", most)
        out = [r for b in texts._code(iter([rows.slice(0, 4), rows.slice(4)])) for r in b.to_pylist()]
        of = {(r["chunk"], r["id"]): r["word"] for r in out if r["own"]}
        found = {r["doc_id"]: [of[r["chunk"], i] for i in texts._numbers(pa.array([r["ids"]]))[0].tolist()] for r in out if r["ids"] is not None}
        assert found == {k: list(dict.fromkeys(u)) for k, u in enumerate(units)}
        n = Counter()
        for r in out:
            if r["id"] is not None:
                n[r["word"], r["lang"]] += r["n"]
        assert n == Counter((w, ["en", None, "de"][k % 3]) for k, u in enumerate(units) for w in u)
