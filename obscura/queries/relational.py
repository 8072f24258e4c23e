"""Queries: sources, joins, aggregates, windows, sets and scalar functions around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from obscura.catalog import table
from obscura.operators import lexicon, texts, trees
from obscura.queries.lexical import sample, sense
from obscura.queries.lexsql import PATHS, SEGMENTS, TERMS, VOC
from obscura.registry import query
from obscura.sources import sinks, tree_source


def t(name):
    return lambda spark, d: table(spark, d, name)


docs, labels, customer, nation, region, part, orders, lineitem, events = (
    t(n) for n in ("documents", "labels", "customer", "nation", "region", "part", "orders", "lineitem", "events")
)


def count(alias="n"):
    return F.count(F.lit(1)).alias(alias)


# -- sources and sinks ----------------------------------------------------------


@query("scan_documents", "SELECT lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, min(doc_id) AS first, max(doc_id) AS last FROM documents GROUP BY lang")
def scan_documents(s, d):
    return docs(s, d).groupBy("lang").agg(count(), F.sum("n_chars").alias("chars"), F.min("doc_id").alias("first"), F.max("doc_id").alias("last"))


@query("scan_pruned_columns", "SELECT doc_id, n_chars FROM documents WHERE n_chars > 5000")
def scan_pruned_columns(s, d):
    return docs(s, d).where("n_chars > 5000").select("doc_id", "n_chars")


NR = "SELECT n_nationkey, n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey"


def nations(s, d):
    n, r = nation(s, d), region(s, d)
    return n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"]).select("n_nationkey", "n_name", "r_name")


query("roundtrip_csv", NR)(lambda s, d: sinks.round_trip(nations(s, d), "csv"))
query("roundtrip_json", NR)(lambda s, d: sinks.round_trip(nations(s, d), "json"))


@query(
    "datasource_tree",
    """WITH RECURSIVE r AS (SELECT CAST(k AS VARCHAR) AS child, '*' AS parent, 1 AS depth FROM range(0, 3) x(k) UNION ALL SELECT r.child || '.' || k, r.child, depth + 1 FROM r, range(0, 3) x(k) WHERE depth < 4),
    k AS (SELECT (p_partkey // 27 % 3) || '.' || (p_partkey // 9 % 3) || '.' || (p_partkey // 3 % 3) || '.' || (p_partkey % 3) AS leaf FROM part),
    c AS (SELECT left(leaf, 2 * l - 1) AS child, count(*) AS parts FROM k, range(1, 5) x(l) GROUP BY ALL) SELECT child, parent, coalesce(parts, 0) AS parts FROM r LEFT JOIN c USING (child)""",
)
def datasource_tree(s, d):
    """Edges of a regular tree, from a data source, with the parts below each node: the last four ternary digits of a key are its leaf."""
    tree_source.register(s)
    tree = s.read.format("obscura_tree").option("fanout", 3).option("depth", 4).load()
    key = F.col("p_partkey")
    leaf = F.concat_ws(".", *((F.floor(key / n) % 3).cast("string") for n in (27, 9, 3, 1)))
    below = part(s, d).select(F.explode(F.array(*(F.substring_index(leaf, ".", l) for l in (1, 2, 3, 4)))).alias("child")).groupBy("child").agg(count("parts"))
    return tree.join(below, "child", "left").select("child", "parent", F.coalesce("parts", F.lit(0)).alias("parts"))


@query("roundtrip_text", "SELECT n_name AS value FROM nation")
def roundtrip_text(s, d):
    """Lines of plain text, written and read."""
    return sinks.round_trip(nation(s, d).select(F.col("n_name").alias("value")), "text")


@query("sink_overwrite_partitions", "SELECT lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY lang")
def sink_overwrite_partitions(s, d):
    """Partitions written twice, as after a failure, hold every row once; partitions that are not written again stay."""
    path = sinks.shared_folder(s, "partitions")
    rows = docs(s, d).select("doc_id", "n_chars", "lang")
    sinks.overwrite_partitions(rows, path, "lang")
    sinks.overwrite_partitions(rows.where("lang = 'en'"), path, "lang")
    return s.read.schema("doc_id bigint, n_chars bigint, lang string").parquet(path).groupBy("lang").agg(count(), F.sum("n_chars").alias("chars"))


@query("sink_partitioned_roundtrip", "SELECT doc_id, n_chars FROM documents WHERE lang = 'de'")
def sink_partitioned_roundtrip(s, d):
    path = sinks.write_partitioned(docs(s, d).select("doc_id", "lang", "n_chars"), "by-lang", "lang")
    return s.read.schema("doc_id bigint, n_chars bigint, lang string").parquet(path).where("lang = 'de'").select("doc_id", "n_chars")


# -- projection and predicates --------------------------------------------------


@query("project_segment_lengths", rf"WITH {SEGMENTS} SELECT doc_id, seg_no, length(segment) AS characters, len(regexp_extract_all(lower(segment), '\p{{L}}+')) AS words FROM seg")
def project_segment_lengths(s, d):
    seg = texts.segments(docs(s, d))
    return seg.select("doc_id", "seg_no", F.length("segment").cast("bigint").alias("characters"), F.size(lexicon.words_of(F.col("segment"))).cast("bigint").alias("words"))


@query("filter_pii_docs", "SELECT doc_id FROM documents WHERE " + " OR ".join(f"regexp_matches(text, '{p}')" for p in texts.PATTERNS.values()))
def filter_pii_docs(s, d):
    hit = None
    for p in texts.JAVA_PATTERNS.values():
        hit = F.col("text").rlike(p) if hit is None else hit | F.col("text").rlike(p)
    return docs(s, d).where(hit).select("doc_id")


@query(
    "predicate_mix",
    "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' ELSE 'credit' END AS side FROM customer WHERE c_acctbal BETWEEN -500 AND 5000 AND c_mktsegment IN ('BUILDING', 'MACHINERY') AND c_name LIKE '%1%' AND c_nationkey IS NOT DISTINCT FROM c_nationkey",
)
def predicate_mix(s, d):
    c = customer(s, d).where(F.col("c_acctbal").between(-500, 5000) & F.col("c_mktsegment").isin("BUILDING", "MACHINERY") & F.col("c_name").like("%1%") & F.col("c_nationkey").eqNullSafe(F.col("c_nationkey")))
    return c.select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").otherwise("credit").alias("side"))


# -- joins ----------------------------------------------------------------------


@query("join_broadcast", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
def join_broadcast(s, d):
    """Two small dimensions, sent to every task of the fact table's scan."""
    c = customer(s, d).join(F.broadcast(nation(s, d)), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region(s, d)), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.groupBy("r_name", "n_name").agg(count())


@query("join_path_levels", f"WITH {TERMS} SELECT level, count(*) AS n FROM term JOIN path USING (word) GROUP BY level")
def join_path_levels(s, d):
    voc = sinks.settled(lexicon.vocabulary(docs(s, d)), "vocabulary")
    terms = texts.content_terms(texts.tokens(texts.segments(docs(s, d))), voc).groupBy("word").agg(count("k"))
    up = lexicon.paths(lexicon.first_sense(voc)).select(F.col("term").alias("word"), F.explode(F.transform("path", lambda p: p["level"])).alias("level"))
    return terms.join(up, "word").groupBy("level").agg(F.sum("k").alias("n"))


@query("join_bucketed", "SELECT o_orderstatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_bucketed(s, d):
    """Both sides written in the same buckets of the key: the join needs no exchange."""
    o = sinks.bucketed(orders(s, d).select("o_orderkey", "o_orderstatus"), "orders", "o_orderkey")
    l = sinks.bucketed(lineitem(s, d).select("l_orderkey", "l_quantity"), "lines", "l_orderkey")
    return o.hint("merge").join(l, o["o_orderkey"] == l["l_orderkey"]).groupBy("o_orderstatus").agg(count(), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("join_sortmerge", "SELECT o_orderpriority, count(*) AS n, round(sum(l_extendedprice), 2) AS price FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_sortmerge(s, d):
    o, l = orders(s, d), lineitem(s, d)
    return o.hint("merge").join(l, o["o_orderkey"] == l["l_orderkey"]).groupBy("o_orderpriority").agg(count(), F.round(F.sum("l_extendedprice"), 2).alias("price"))


@query("join_shuffle_hash", "SELECT quality, toxic, count(*) AS n, round(avg(n_chars), 4) AS chars FROM documents JOIN labels USING (doc_id) GROUP BY quality, toxic")
def join_shuffle_hash(s, d):
    return docs(s, d).select("doc_id", "n_chars").join(labels(s, d).hint("shuffle_hash"), "doc_id").groupBy("quality", "toxic").agg(count(), F.round(F.avg("n_chars"), 4).alias("chars"))


@query("join_theta_band", "WITH b AS (SELECT k * 10 AS lo, k * 10 + 10 AS hi FROM range(0, 6) x(k)) SELECT lo, hi, count(*) AS n FROM part JOIN b ON lo <= p_size AND p_size < hi GROUP BY lo, hi")
def join_theta_band(s, d):
    bands = s.range(6).select((F.col("id") * 10).alias("lo"), (F.col("id") * 10 + 10).alias("hi"))
    return part(s, d).join(F.broadcast(bands), (F.col("lo") <= F.col("p_size")) & (F.col("p_size") < F.col("hi"))).groupBy("lo", "hi").agg(count())


@query(
    "join_interval",
    r"""WITH i AS (SELECT unnest(regexp_extract_all(text, '\b\d{1,3}\.\d{1,3}\.\d{1,3}\.\d{1,3}\b')) AS ip FROM documents), x AS (SELECT list_transform(string_split(ip, '.'), lambda y: y::BIGINT) AS q FROM i),
    n AS (SELECT q[1] * 16777216 + q[2] * 65536 + q[3] * 256 + q[4] AS v FROM x) SELECT v // 65536 * 65536 AS lo, v // 65536 * 65536 + 65535 AS hi, count(*) AS n FROM n GROUP BY 1, 2""",
)
def join_interval(s, d):
    """Addresses in /16 blocks: the block number is the equality key, the interval test follows."""
    ips = docs(s, d).select(F.explode(F.regexp_extract_all("text", F.lit(texts.JAVA_PATTERNS["ip"]), F.lit(0))).alias("ip")).select(F.split("ip", r"\.").alias("q"))
    q = lambda k: F.get("q", F.lit(k)).cast("bigint")
    n = ips.select((q(0) * 16777216 + q(1) * 65536 + q(2) * 256 + q(3)).alias("v")).withColumn("block", F.shiftright("v", 16))
    blocks = n.select("block").distinct().select("block", F.shiftleft("block", 16).alias("lo"), (F.shiftleft("block", 16) + 65535).alias("hi"))
    return n.join(blocks, "block").where("lo <= v and v <= hi").groupBy("lo", "hi").agg(count())


@query(
    "join_asof",
    """SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY user_id, ts) v ON p.user_id = v.user_id AND p.ts > v.ts""",
)
def join_asof(s, d):
    """Last earlier view of the same user, for each purchase: one window over both kinds, no pairs."""
    e = events(s, d).where("event_type in ('purchase', 'view')")
    e = e.withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(Window.unboundedPreceding, -1)
    view = F.when(F.col("event_type") == "view", F.struct("ts", "event_id"))
    return e.withColumn("v", F.max(view).over(w)).where("event_type = 'purchase'").select("event_id", F.col("v.event_id").alias("view_id"))


IN98 = "SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderdate >= '1998-01-01' AND o_orderdate < '1999-01-01'"


def of98(s, d):
    return orders(s, d).where("o_orderdate >= timestamp_ntz'1998-01-01' and o_orderdate < timestamp_ntz'1999-01-01'")


@query("join_semi", f"SELECT c_custkey FROM customer WHERE EXISTS ({IN98})")
def join_semi(s, d):
    c = customer(s, d)
    return c.join(of98(s, d), F.col("o_custkey") == c["c_custkey"], "left_semi").select("c_custkey")


@query("join_anti", f"SELECT c_custkey FROM customer WHERE NOT EXISTS ({IN98})")
def join_anti(s, d):
    c = customer(s, d)
    return c.join(of98(s, d), F.col("o_custkey") == c["c_custkey"], "left_anti").select("c_custkey")


@query("join_left_outer", "SELECT lang, count(*) AS n, count(quality) AS labelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY lang")
def join_left_outer(s, d):
    return docs(s, d).select("doc_id", "lang").join(labels(s, d), "doc_id", "left").groupBy("lang").agg(count(), F.count("quality").alias("labelled"))


@query("join_full_outer", "SELECT count(*) AS n, count(d.doc_id) AS docs, count(l.doc_id) AS labels FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def join_full_outer(s, d):
    a, b = docs(s, d).select("doc_id"), labels(s, d).select(F.col("doc_id").alias("l_id"))
    return a.join(b, a["doc_id"] == b["l_id"], "full").agg(count(), F.count("doc_id").alias("docs"), F.count("l_id").alias("labels"))


@query(
    "join_cross_levels",
    """SELECT geo_level, segment_level, geo_level + segment_level AS height, count(*) AS groups FROM (SELECT DISTINCT geo_level, segment_level,
      CASE geo_level WHEN 0 THEN CAST(c_custkey AS VARCHAR) WHEN 1 THEN n_name WHEN 2 THEN r_name ELSE '*' END AS a, CASE segment_level WHEN 0 THEN c_mktsegment ELSE '*' END AS b
      FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey, range(0, 4) x(geo_level), range(0, 2) y(segment_level)) GROUP BY ALL""",
)
def join_cross_levels(s, d):
    """Customers crossed with all pairs of a level of their place and one of their segment: the groups that each pair leaves."""
    c = customer(s, d).join(F.broadcast(nations(s, d)), F.col("c_nationkey") == F.col("n_nationkey"))
    grid = s.range(4).select(F.col("id").alias("geo_level")).crossJoin(s.range(2).select(F.col("id").alias("segment_level")))
    at = lambda level, *nodes: F.get(F.array(*nodes), F.col(level).cast("int"))
    star, place, seg = F.lit("*"), F.col("c_custkey").cast("string"), "c_mktsegment"
    held = c.crossJoin(F.broadcast(grid)).select("geo_level", "segment_level", at("geo_level", place, "n_name", "r_name", star).alias("a"), at("segment_level", seg, star).alias("b")).distinct()
    return held.groupBy("geo_level", "segment_level").agg(count("groups")).withColumn("height", F.col("geo_level") + F.col("segment_level"))


#: Paths of the word sample alone.
SAMPLE_PATHS = f"""WITH {VOC}, s AS (SELECT word, lang, CAST(least(length(word), 6) AS INT) AS h FROM fs WHERE lang = 'en' AND length(word) >= 5 ORDER BY md5(word), word LIMIT 50)
    SELECT word, CAST(h - k + 1 AS INT) AS level, lang || '/' || left(word, k) AS node FROM s, range(1, 7) r(k) WHERE k <= h
    UNION ALL SELECT word, h + 1, lang FROM s UNION ALL SELECT word, h + 2, '*' FROM s UNION ALL SELECT word, 0, word FROM s"""


@query("join_lateral", SAMPLE_PATHS)
def join_lateral(s, d):
    """Each word with the rows of a function of its own columns."""
    w = sample(s, d).join(sense(s, d).select("word", "lang"), "word")
    w.select("word", F.concat(F.array("word"), lexicon.levels(F.col("word"), F.col("lang"))).alias("up")).createOrReplaceTempView("obscura_lateral")
    return s.sql("SELECT w.word, x.pos AS level, x.col AS node FROM obscura_lateral w JOIN LATERAL posexplode(w.up) x")


# -- aggregates -----------------------------------------------------------------


@query("agg_hash", r"SELECT lang, source, CAST(sum(len(regexp_extract_all(lower(text), '\p{L}+'))) AS BIGINT) AS tokens FROM documents GROUP BY lang, source")
def agg_hash(s, d):
    return docs(s, d).groupBy("lang", "source").agg(F.sum(F.size(lexicon.words_of(F.col("text")))).alias("tokens"))


@query("agg_distinct", f"WITH {VOC} SELECT lang, count(DISTINCT word) AS words, count(DISTINCT doc_id) AS docs FROM w GROUP BY lang")
def agg_distinct(s, d):
    per = docs(s, d).select("lang", "doc_id", F.explode(lexicon.words_of(F.col("text"))).alias("word"))
    return per.groupBy("lang").agg(F.countDistinct("word").alias("words"), F.countDistinct("doc_id").alias("docs"))


@query("agg_grouping_sets", "SELECT r_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY GROUPING SETS ((r_name, c_mktsegment), (r_name), ())")
def agg_grouping_sets(s, d):
    full = customer(s, d).join(F.broadcast(nations(s, d)), F.col("c_nationkey") == F.col("n_nationkey"))
    return full.groupingSets([["r_name", "c_mktsegment"], ["r_name"], []], "r_name", "c_mktsegment").agg(count())


@query("agg_cube", "SELECT p_brand, p_type, CAST(grouping(p_brand) * 2 + grouping(p_type) AS BIGINT) AS gid, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)")
def agg_cube(s, d):
    return part(s, d).cube("p_brand", "p_type").agg(F.grouping_id().alias("gid"), count())


@query("agg_rollup_volumes", "SELECT r_name, n_name, count(*) AS volume FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup_volumes(s, d):
    return customer(s, d).join(F.broadcast(nations(s, d)), F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(count("volume"))


PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")


@query("agg_pivot", "SELECT CAST(year(o_orderdate) AS INT) AS y, " + ", ".join(f"count(*) FILTER (WHERE o_orderpriority = '{p}') AS p{p[0]}" for p in PRIORITIES) + " FROM orders GROUP BY 1")
def agg_pivot(s, d):
    p = orders(s, d).groupBy(F.year("o_orderdate").alias("y")).pivot("o_orderpriority", list(PRIORITIES)).count()
    return p.select("y", *(F.coalesce(F.col(f"`{x}`"), F.lit(0)).alias(f"p{x[0]}") for x in PRIORITIES))


@query("agg_filter", "SELECT lang, count(*) FILTER (WHERE toxic = 1) AS toxic, count(*) FILTER (WHERE quality = 0) AS poor FROM documents JOIN labels USING (doc_id) GROUP BY lang")
def agg_filter(s, d):
    return docs(s, d).select("doc_id", "lang").join(labels(s, d), "doc_id").groupBy("lang").agg(F.count_if(F.col("toxic") == 1).alias("toxic"), F.count_if(F.col("quality") == 0).alias("poor"))


@query("agg_collect", "SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) AS nations FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def agg_collect(s, d):
    return nations(s, d).groupBy("r_name").agg(F.array_join(F.sort_array(F.collect_set("n_name")), ",").alias("nations"))


@query("agg_min_by", "SELECT p_brand, p_name FROM (SELECT p_brand, p_name, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) WHERE k = 1")
def agg_min_by(s, d):
    return part(s, d).groupBy("p_brand").agg(F.min_by("p_name", F.struct(-F.col("p_retailprice"), F.col("p_partkey"))).alias("p_name"))


@query("agg_percentile", "SELECT lang, quantile_cont(n_chars, 0.25)::DOUBLE AS q1, quantile_cont(n_chars, 0.5)::DOUBLE AS q2, quantile_cont(n_chars, 0.75)::DOUBLE AS q3 FROM documents GROUP BY lang")
def agg_percentile(s, d):
    return docs(s, d).groupBy("lang").agg(*(F.percentile("n_chars", F.lit(q)).alias(f"q{k}") for k, q in ((1, 0.25), (2, 0.5), (3, 0.75))))


@query("agg_listagg", "SELECT conv_id, string_agg(role, '>' ORDER BY turn) AS roles FROM conversations GROUP BY conv_id")
def agg_listagg(s, d):
    c = table(s, d, "conversations")
    return c.groupBy("conv_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]), ">").alias("roles"))


# -- windows, sorts, sets -------------------------------------------------------


@query(
    "win_ranking",
    "SELECT c_custkey, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER v AS INT) AS rk, CAST(dense_rank() OVER v AS INT) AS dr, CAST(ntile(4) OVER w AS INT) AS nt FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey), v AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)",
)
def win_ranking(s, d):
    w, v = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey"), Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    return customer(s, d).select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("nt"))


@query(
    "win_analytic",
    """SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice) OVER w AS after, first(o_totalprice) OVER w AS first, last(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last,
    nth_value(o_totalprice, 2) OVER w AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)""",
)
def win_analytic(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    whole, p = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing), "o_totalprice"
    return orders(s, d).select("o_orderkey", F.lag(p).over(w).alias("before"), F.lead(p).over(w).alias("after"), F.first(p).over(w).alias("first"), F.last(p).over(whole).alias("last"), F.nth_value(p, 2).over(w).alias("second"))


@query("win_rows_frame", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS mean FROM events")
def win_rows_frame(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return events(s, d).select("event_id", F.round(F.avg("value").over(w), 6).alias("mean"))


@query("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range_frame(s, d):
    e = events(s, d).withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    return e.select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@query(
    "win_running_share",
    f"WITH {VOC}, f AS (SELECT word, CAST(sum(n) AS BIGINT) AS n FROM voc GROUP BY word), r AS (SELECT *, sum(n) OVER () AS total FROM f), k AS (SELECT * FROM r ORDER BY n DESC, word LIMIT 500) SELECT word, round(CAST(sum(n) OVER (ORDER BY n DESC, word) AS DOUBLE) / total, 9) AS share FROM k",
)
def win_running_share(s, d):
    f = lexicon.vocabulary(docs(s, d)).groupBy("word").agg(F.sum("n").alias("n"))
    top = f.orderBy(F.desc("n"), "word").limit(500).join(F.broadcast(f.agg(F.sum("n").alias("total"))))
    return top.select("word", F.round(F.sum("n").over(Window.orderBy(F.desc("n"), "word")).cast("double") / F.col("total"), 9).alias("share"))


@query("sort_limit", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20")
def sort_limit(s, d):
    return docs(s, d).select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(20)


@query("limit_offset", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20 OFFSET 20")
def limit_offset(s, d):
    return docs(s, d).select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").offset(20).limit(20)


@query("topk_per_group", f"WITH {VOC} SELECT lang, word, n FROM voc QUALIFY row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) <= 5")
def topk_per_group(s, d):
    w = Window.partitionBy("lang").orderBy(F.desc("n"), "word")
    return lexicon.vocabulary(docs(s, d)).withColumn("k", F.row_number().over(w)).where("k <= 5").select("lang", "word", "n")


def of(lang):
    return lambda s, d: lexicon.vocabulary(docs(s, d)).where(F.col("lang") == lang).select("word")


for _name, _op, _sql in (("set_union", "union", "UNION"), ("set_intersect", "intersect", "INTERSECT"), ("set_except", "subtract", "EXCEPT")):
    query(_name, f"WITH {VOC} SELECT word FROM voc WHERE lang = 'fr' {_sql} SELECT word FROM voc WHERE lang = 'es'")(
        lambda s, d, op=_op: getattr(of("fr")(s, d), op)(of("es")(s, d)).distinct()
    )


# -- scalar functions -----------------------------------------------------------


@query(
    "fn_string",
    "SELECT n_name, lower(n_name) AS low, substring(n_name, 2, 3) AS mid, replace(n_name, 'A', '_') AS rep, lpad(n_name, 12, '.') AS pad, trim('  ' || n_name || ' ') AS trimmed, translate(n_name, 'AEI', 'aei') AS tr, levenshtein(n_name, 'FRANCE') AS dist, md5(n_name) AS digest, regexp_replace(n_name, '[AEIOU]+', '-', 'g') AS rx FROM nation",
)
def fn_string(s, d):
    c = F.col("n_name")
    return nation(s, d).select(
        c, F.lower(c).alias("low"), F.substring(c, 2, 3).alias("mid"), F.replace(c, F.lit("A"), F.lit("_")).alias("rep"), F.lpad(c, 12, ".").alias("pad"), F.trim(F.concat(F.lit("  "), c, F.lit(" "))).alias("trimmed"),
        F.translate(c, "AEI", "aei").alias("tr"), F.levenshtein(c, F.lit("FRANCE")).cast("bigint").alias("dist"), F.md5(c).alias("digest"), F.regexp_replace(c, "[AEIOU]+", "-").alias("rx"),
    )


@query(
    "fn_date",
    "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, CAST(year(o_orderdate) AS INT) AS y, CAST(quarter(o_orderdate) AS INT) AS q, CAST(dayofyear(o_orderdate) AS INT) AS doy, strftime(o_orderdate + INTERVAL 40 DAY, '%Y-%m-%d') AS later, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INT) AS days FROM orders",
)
def fn_date(s, d):
    c = F.col("o_orderdate")
    return orders(s, d).select(
        "o_orderkey", F.date_format(F.date_trunc("month", c), "yyyy-MM-dd").alias("month"), F.year(c).alias("y"), F.quarter(c).alias("q"), F.dayofyear(c).alias("doy"),
        F.date_format(F.date_add(c, 40), "yyyy-MM-dd").alias("later"), F.datediff(c, F.lit("1995-01-01")).alias("days"),
    )


@query("fn_math", "SELECT p_partkey, round(log2(p_size), 6) AS bits, round(pow(p_size, 1.5), 4) AS pw, round(sqrt(p_retailprice), 4) AS root, least(p_size, 25) AS lo, greatest(p_size, 25) AS hi, CAST(factorial(p_size % 10) AS BIGINT) AS fact FROM part")
def fn_math(s, d):
    c = F.col("p_size")
    return part(s, d).select(
        "p_partkey", F.round(F.log2(c), 6).alias("bits"), F.round(F.pow(c, F.lit(1.5)), 4).alias("pw"), F.round(F.sqrt("p_retailprice"), 4).alias("root"), F.least(c, F.lit(25)).alias("lo"), F.greatest(c, F.lit(25)).alias("hi"), F.factorial(c % 10).alias("fact")
    )


@query(
    "fn_array",
    "WITH a AS (SELECT r_name, list(n_nationkey ORDER BY n_nationkey) AS k FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name) SELECT r_name, CAST(len(k) AS INT) AS n, array_to_string(list_transform(k, lambda x: x * 2), ',') AS twice, array_to_string(list_filter(k, lambda x: x % 2 = 0), ',') AS even, CAST(list_sum(k) AS INT) AS total, array_to_string(list_reverse(k), ',') AS back, array_to_string(k[1:2], ',') AS head FROM a",
)
def fn_array(s, d):
    a = nations(s, d).groupBy("r_name").agg(F.sort_array(F.collect_list("n_nationkey")).alias("k"))
    text = lambda x: F.array_join(F.transform(x, lambda y: y.cast("string")), ",")
    return a.select(
        "r_name", F.size("k").alias("n"), text(F.transform("k", lambda x: x * 2)).alias("twice"), text(F.filter("k", lambda x: x % 2 == 0)).alias("even"),
        F.aggregate("k", F.lit(0), lambda x, y: x + y).alias("total"), text(F.reverse("k")).alias("back"), text(F.slice("k", 1, 2)).alias("head"),
    )


@query("fn_map", "SELECT r_name, string_agg(n_name || '=' || length(n_name), ',' ORDER BY n_name) FILTER (WHERE length(n_name) > 5) AS long FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def fn_map(s, d):
    m = nations(s, d).groupBy("r_name").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("n_name", F.length("n_name").alias("l"))))).alias("m"))
    long = F.map_filter("m", lambda k, v: v > 5)
    text = F.array_join(F.transform(F.sort_array(F.map_entries(long)), lambda e: F.concat(e["key"], F.lit("="), e["value"].cast("string"))), ",")
    return m.select("r_name", F.when(F.size(long) > 0, text).alias("long"))


@query("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(s, d):
    return events(s, d).select("event_id", F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))


@query("fn_vector_cosine", "WITH z AS (SELECT embedding AS e0 FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_cosine_similarity(embedding::DOUBLE[], e0::DOUBLE[]), 5) + 0.0 AS cosine FROM embeddings, z")
def fn_vector_cosine(s, d):
    e = table(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"))
    first = F.broadcast(e.where("vec_id = 0").select(F.col("e").alias("e0")))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda x, y: x + y)
    return e.join(first).select("vec_id", (F.round(dot("e", "e0") / F.sqrt(dot("e", "e")) / F.sqrt(dot("e0", "e0")), 5) + 0.0).alias("cosine"))


@query("pages_text", "SELECT page_id, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS characters, len(regexp_extract_all(html, '<a ')) AS links FROM pages")
def pages_text(s, d):
    return table(s, d, "pages").select("page_id", F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("bigint").alias("characters"), F.regexp_count("html", F.lit("<a ")).cast("bigint").alias("links"))


@query("cte_recursive_paths", "SELECT n_name AS node, unnest([n_name, r_name, '*']) AS above FROM nation JOIN region ON n_regionkey = r_regionkey")
def cte_recursive_paths(s, d):
    n, r = nation(s, d), region(s, d)
    edge = trees.edges(n.join(r, n["n_regionkey"] == r["r_regionkey"]), [F.col("n_name"), F.col("r_name"), F.lit("*")])
    edge.createOrReplaceTempView("obscura_edge")
    n.createOrReplaceTempView("obscura_nation")
    return s.sql("WITH RECURSIVE up(node, above) AS (SELECT n_name, n_name FROM obscura_nation UNION ALL SELECT up.node, e.parent FROM up JOIN obscura_edge e ON e.child = up.above) SELECT node, above FROM up")


@query(
    "subquery_exists",
    "WITH m AS (SELECT c_nationkey, avg(o_totalprice) AS mean FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1) SELECT c_custkey FROM customer c JOIN m USING (c_nationkey) WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > mean)",
)
def subquery_exists(s, d):
    o, c = orders(s, d), customer(s, d)
    mean = o.join(c, o["o_custkey"] == c["c_custkey"]).groupBy("c_nationkey").agg(F.avg("o_totalprice").alias("mean"))
    most = o.groupBy("o_custkey").agg(F.max("o_totalprice").alias("top"))
    full = c.join(F.broadcast(mean), "c_nationkey").join(most, F.col("o_custkey") == F.col("c_custkey"))
    return full.where("top > mean").select("c_custkey")

