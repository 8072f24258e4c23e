"""Properties of whole frames: plans, workloads, streams, sketches."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from obscura import registry
from obscura.operators import lexicon, texts, trees
from obscura.plans import chooser

SF = "/root/testdata/sf0.001"
entry._load()


def rows(spark, name):
    return registry.QUERIES[name](entry._ready(spark), SF).collect()


def test_scans_are_pruned_and_filters_pushed(spark):
    plan = chooser.physical(registry.QUERIES["scan_pruned_columns"](spark, SF))
    assert "ReadSchema: struct<doc_id:bigint,n_chars:bigint>" in plan and "PushedFilters: [IsNotNull(n_chars), GreaterThan(n_chars,5000)]" in plan


def test_no_cartesian_products(spark):
    for name in ("problems", "volumes_lexical", "min_cost_relational", "generalise_customers", "join_interval"):
        assert not chooser.has_cross_join(registry.QUERIES[name](spark, SF)), name


def test_kernel_needs_no_shuffle_of_its_own(spark):
    from obscura.operators import search

    p = spark.range(10).select(F.col("id").alias("doc_id"), F.lit(0).alias("seg_no"), F.expr("array(array(1L, 2L, 8L))").alias("vols"))
    assert chooser.exchanges(search.solve(search.with_target(p, 4), "hillclimb")) == 0


def test_methods_rank_as_expected(spark):
    cost = {(r["method"], r["size"], r["t"]): r["cost"] for r in rows(spark, "wl_cost_quality")}
    for size in (10, 20, 30, 40, 50):
        for t in (1024, 4096, 16384):
            c = lambda m: cost[m, size, t]
            assert c("min_cost_dominance") <= c("hillclimb") + 1e-9 <= c("multistep_2") + 2e-9 <= c("multistep_1") + 3e-9 <= c("start") + 4e-9
    mean = lambda m: sum(v for k, v in cost.items() if k[0] == m)
    assert mean("hillclimb") < 1.05 * mean("min_cost_dominance") + 0.05


def test_domain_searches_agree_over_the_grid(spark):
    exact = {(r["size"], r["t"]): r["domain"] for r in rows(spark, "wl_min_domain")}
    deep = rows(spark, "wl_min_domain_dfs")
    assert len(deep) == 25 and all(r["domain"] == exact[r["size"], r["t"]] for r in deep if r["exact"])
    assert all(exact[s, t] >= t for s, t in exact)


def test_least_domain_leaves_terms_as_they_are(spark):
    share = {(r["method"], r["size"]): r["zero"] for r in rows(spark, "wl_p1_vs_p2_cost")}
    assert all(share["min_domain_dp", s] > 0.4 for s in (10, 20, 30, 40, 50))
    assert share["min_domain_dp", 10] > share["min_cost_dominance", 10]


def test_utility_falls_with_the_threshold(spark):
    cosine = [r["cosine"] for r in sorted(rows(spark, "wl_utility"), key=lambda r: r["t"])]
    assert cosine == sorted(cosine, reverse=True)
    u = rows(spark, "utility_vs_suppression")[0]
    assert u["ordered"] and u["generalised"] >= u["suppressed"]


def test_alpha_leaves_the_ranking(spark):
    x = {(r["alpha"], r["method"], r["size"]): r["cost"] for r in rows(spark, "wl_alpha")}
    assert all(x[a, "min_cost_dominance", s] <= x[a, "hillclimb", s] + 1e-9 for a in (0.25, 0.5, 0.75) for s in (10, 50))


def test_sketches_are_close(spark):
    exact = {r["node"]: r["volume"] for r in rows(spark, "volumes_dag")}
    near = {r["node"]: r["volume"] for r in rows(spark, "volumes_dag_sketch")}
    assert all(abs(near[n] - v) <= max(1, 0.05 * v) for n, v in exact.items())


def test_cuts_over_sentences(spark):
    for name, order in (("min_domain_prune_counts", ("none", "bound", "bound_stop", "full")), ("min_cost_prune_counts", ("none", "local", "both"))):
        seen = {r["prune"]: r["visited"] for r in rows(spark, name)}
        assert [seen[x] for x in order] == sorted((seen[x] for x in order), reverse=True)


def test_corpus_entropies_against_all_combinations(spark):
    from obscura.operators import kernels, search
    from obscura.queries.detecting import small_problems

    p = small_problems(spark, SF).cache()
    got = {(r["doc_id"], r["seg_no"]): tuple(r["levels"]) for r in search.solve(p, "min_cost_dominance", ents="ents").collect()}
    some = [r for r in p.collect() if r["seg_no"] % 5 == 0]
    assert len(some) > 50
    for r in some:
        assert got[r["doc_id"], r["seg_no"]] == kernels.least_cost_brute(kernels.Scale(r["vols"], r["t"], r["alpha"], r["ents"])).levels


def test_no_sentence_is_left_out(spark):
    want = len(rows(spark, "problems"))
    assert want > 4000
    for name in ("min_cost_dominance", "hillclimb", "render_generalised", "multistep_d1", "utility_cosine"):
        assert len(rows(spark, name)) == want, name


def test_closures_of_any_depth_and_cycles(spark):
    deep = spark.createDataFrame([(f"n{k}", f"n{k + 1}") for k in range(30)], "child string, parent string")
    closed = trees.closure(deep)
    assert closed.count() == 31 and closed.agg(F.max("level")).first()[0] == 30
    assert {r["node"]: r["volume"] for r in trees.volumes(closed).collect()} == {f"n{k}": 1 for k in range(31)}
    ring = spark.createDataFrame([("leaf", "a"), ("a", "b"), ("b", "c"), ("c", "a"), ("x", "x"), ("c", "top")], "child string, parent string")
    with pytest.raises(ValueError):
        trees.closure(ring)
    with pytest.raises(ValueError):
        trees.closure(ring.where("child <> 'leaf' and child <> 'x' and parent <> 'top'"))
    found = {(r["kind"], r["node"]) for r in trees.violations(ring).collect()}
    assert {("cycle", "a"), ("cycle", "b"), ("cycle", "c"), ("loop", "x"), ("root", "top"), ("parents", "c")} <= found and ("cycle", "leaf") not in found
    assert trees.closure(deep.limit(0)).count() == 0


def test_printing_keeps_what_is_not_replaced(spark):
    df = spark.createDataFrame([("A  Cat, and the CAT!", ["cat"], ["en/c"]), ("İ cat", ["cat"], ["en/c"])], "s string, t array<string>, n array<string>")
    got = [r["x"] for r in df.select(texts.render(F.col("s"), F.col("t"), F.col("n")).alias("x")).collect()]
    assert got[0] == "A  en/c, and the en/c!" and got[1].endswith(" en/c")


def test_reports_link_to_enough_records(spark):
    assert all(r["within"] and r["least_links"] >= 8 for r in rows(spark, "wl_linkage"))
    for r in rows(spark, "wl_k_anonymity"):
        assert r["kind"] == "part" or r["within"]


def test_three_steps_against_the_descent_and_the_least_domain(spark):
    cost = {}
    for r in rows(spark, "wl_p1_vs_p2_cost"):
        cost.setdefault(r["method"], []).append(r["cost"])
    mean = {m: sum(c) / len(c) for m, c in cost.items()}
    assert mean["min_cost_dominance"] <= mean["hillclimb"] < mean["multistep_3"] and mean["hillclimb"] < mean["min_domain_dp"]


def test_words_and_levels(spark):
    df = spark.createDataFrame([(1, "Ab ab, été! x1y", "fr"), (2, None, "fr"), (3, "", "de")], "doc_id long, text string, lang string")
    voc = {(r["word"], r["lang"]): r["n"] for r in lexicon.vocabulary(df).collect()}
    assert voc == {("ab", "fr"): 2, ("été", "fr"): 1, ("x", "fr"): 1, ("y", "fr"): 1}
    up = spark.createDataFrame([("abcdefgh", "en")], "w string, l string").select(lexicon.levels(F.col("w"), F.col("l")).alias("x")).first()["x"]
    assert up == ["en/abcdef", "en/abcde", "en/abcd", "en/abc", "en/ab", "en/a", "en", "*"]


def test_entry(spark):
    assert entry.entry(spark).columns == ["doc_id", "seg_no", "text"]
