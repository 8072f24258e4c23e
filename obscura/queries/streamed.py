"""Queries over streams; each equals what a batch over the same rows gives."""

from __future__ import annotations

from pyspark.sql import functions as F

from obscura.catalog import table
from obscura.operators import lexicon, search, texts
from obscura.queries import solversql
from obscura.queries.lexsql import PATHS, VOC
from obscura.registry import query
from obscura.sources import sinks
from obscura.streaming import pipelines as P


def events(s, d):
    return P.timed(P.stream(s, d, "events"))


def as_text(df):
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd HH:mm:ss"))


@query("stream_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(s, d):
    return as_text(P.collected(P.windowed(events(s, d), "1 day"), "tumbling", P.newest(["start", "event_type"])))


@query(
    "stream_sliding",
    "SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(0, 4) x(k) GROUP BY 1, 2",
)
def stream_sliding(s, d):
    return as_text(P.collected(P.windowed(events(s, d), "1 day", "6 hours"), "sliding", P.newest(["start", "event_type"])))


@query(
    "stream_session",
    """WITH g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 1 WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL THEN 1 ELSE 0 END AS cut FROM events),
    h AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM h GROUP BY user_id, k""",
)
def stream_session(s, d):
    """Sessions in append mode; a heartbeat behind the last event closes those that are open."""
    rows = table(s, d, "events")
    both = P.in_turn([rows, P.heartbeat(rows)], "sessions-in")
    return as_text(P.drained(P.sessions(P.timed(both), "30 minutes"), "sessions").where("user_id >= 0"))


#: Events of the first, second and last batch; a row is late by the watermark that stood before the batch ahead of its own.
FIRST, SECOND, LATE = "event_id % 7 BETWEEN 1 AND 5", "event_id % 7 = 6", "event_id % 7 = 0"


@query(
    "stream_late",
    f"""WITH m AS (SELECT max(ts) - INTERVAL 2 HOUR AS mark FROM events WHERE {FIRST})
    SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, m WHERE NOT {LATE} OR date_trunc('day', ts) + INTERVAL 1 DAY > mark GROUP BY 1, 2""",
)
def stream_late(s, d):
    """Windows of a day with a watermark of two hours: rows that come after their window is closed are dropped, others count."""
    rows = table(s, d, "events")
    both = P.in_turn([rows.where(x) for x in (FIRST, SECOND, LATE)], "late-in")
    return as_text(P.collected(P.windowed(P.timed(both), "1 day"), "late", P.newest(["start", "event_type"])))


@query("stream_dedup", "SELECT event_id, user_id, event_type FROM events")
def stream_dedup(s, d):
    """Every file arrives twice; rows pass once."""
    e = P.stream(s, d, "events")
    both = P.timed(e.unionByName(P.stream(s, d, "events")), "400 days")
    return P.drained(P.deduplicated(both).select("event_id", "user_id", "event_type"), "dedup")


@query(
    "stream_interval_join",
    "SELECT b.event_id AS buy_id, v.event_id AS view_id FROM events b JOIN events v ON b.user_id = v.user_id AND b.event_type = 'purchase' AND v.event_type = 'view' AND v.ts <= b.ts AND v.ts >= b.ts - INTERVAL 1 HOUR",
)
def stream_interval_join(s, d):
    return P.drained(P.viewed_then_bought(P.timed(P.stream(s, d, "events"), "400 days"), P.timed(P.stream(s, d, "events"), "400 days")), "interval")


@query("stream_budget", "SELECT user_id, count(*) AS spent, greatest(count(*) - 20, 0) AS over FROM events GROUP BY user_id")
def stream_budget(s, d):
    return P.collected(P.budgets(P.stream(s, d, "events")), "budget", P.newest(["user_id"]))


@query("stream_vocabulary", f"WITH {VOC.replace('FROM documents', 'FROM (SELECT conv_id AS doc_id, role AS lang, text FROM conversations)')} SELECT word, lang AS role, n FROM voc")
def stream_vocabulary(s, d):
    """Running word counts by role, refreshed by micro-batch."""
    turns = P.stream(s, d, "conversations").select(F.col("role").alias("lang"), "text")
    return P.collected(lexicon.vocabulary(turns), "vocabulary", P.newest(["word", "lang"])).withColumnRenamed("lang", "role")


TURNS = f"""{PATHS}, stop AS (SELECT word FROM voc GROUP BY word ORDER BY sum(n) DESC, word LIMIT {texts.STOP_WORDS}),
tw AS (SELECT conv_id, turn, unnest(ws) AS word, generate_subscripts(ws, 1) AS pos FROM (SELECT conv_id, turn, regexp_extract_all(lower(text), '\\p{{L}}+') AS ws FROM conversations)),
tt AS (SELECT conv_id, turn, word, min(pos) AS pos FROM tw WHERE word IN (SELECT word FROM fs) AND word NOT IN (SELECT word FROM stop) GROUP BY ALL),
rk AS (SELECT conv_id * 100000 + turn AS pid, word, row_number() OVER (PARTITION BY conv_id, turn ORDER BY pos) AS i, count(*) OVER (PARTITION BY conv_id, turn) AS m FROM tt),
p AS MATERIALIZED (SELECT pid, m, i, level, volume FROM rk JOIN path USING (word))"""


@query(
    "stream_sanitize",
    solversql.query(solversql.DESCENT, "SELECT pid // 100000 AS conv_id, pid % 100000 AS turn, array_to_string(lv, ',') AS levels, cost < 1e300 AS feasible FROM sol", 64, 0.5, TURNS),
)
def stream_sanitize(s, d):
    """Turns of conversations sanitised as they arrive, the terms of a turn together; the lexical tree is the static side."""
    voc = sinks.settled(lexicon.vocabulary(table(s, d, "documents")), "vocabulary")
    tree = sinks.settled(lexicon.volume_paths(lexicon.first_sense(voc)), "paths")
    stop = sinks.settled(lexicon.frequent(voc, texts.STOP_WORDS), "stop")
    return P.each_batch(P.stream(s, d, "conversations"), "sanitize", lambda batch: sanitized(batch, tree, stop))


def sanitized(turns, tree, stop, t: int = 64):
    """conv_id, turn, levels and feasible of each turn that has a word of the tree which is not common, by the descent."""
    tok = turns.select(F.col("conv_id").alias("doc_id"), F.col("turn").alias("seg_no"), F.posexplode(lexicon.words_of(F.col("text"))).alias("pos", "word"))
    terms = tok.join(F.broadcast(stop), "word", "left_anti").groupBy("doc_id", "seg_no", "word").agg(F.min("pos").alias("pos"))
    p = search.with_target(texts.problems(terms, tree), t)
    x = search.solve(p, "hillclimb")
    return x.select(F.col("doc_id").alias("conv_id"), F.col("seg_no").alias("turn"), F.array_join(F.transform("levels", lambda l: l.cast("string")), ",").alias("levels"), "feasible")
