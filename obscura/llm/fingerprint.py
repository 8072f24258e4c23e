"""Exact fingerprints: a wide hash of the canonical text, proven by comparing bytes.

The canonical text is NFKC-normalised, case-folded, with white space folded to single
spaces and trimmed. Its fingerprint is the hexadecimal 128-bit xxhash. Documents that
share a hash are compared byte by byte: they are grouped by hash and canonical text,
and should two texts of one hash differ, both fingerprints are extended by a SHA-256
of the canonical text.

Defined results: a null text counts as empty; equal texts have equal fingerprints,
whatever their ids; rows that share a doc_id are ordered by text; a null doc_id
sorts last in descending order; an empty table gives an empty result; other columns
are not looked at.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from obscura.llm.common import batch, broadcast_if, join_groups, settle, text_or_empty

#: Cells of the id histogram for each task's share.
CELLS = 16


def canonical(text: str) -> str:
    if not text.isascii():
        text = unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", text).casefold())
    else:
        text = text.lower()
    return " ".join(text.split())


def digest(canon: str, clashing: frozenset[str] = frozenset()) -> str:
    raw = canon.encode()
    found = xxhash.xxh3_128_hexdigest(raw)
    return f"{found}-{hashlib.sha256(raw).hexdigest()}" if found in clashing else found


def clashes(docs: DataFrame) -> frozenset[str]:
    """Hashes that canonical texts of different bytes share; none are to be expected."""
    texts = docs.select(text_or_empty().alias("text"))
    schema = pa.schema([("hash", pa.string()), ("canon", pa.string())])

    def run(batches: Iterator[pa.RecordBatch], keep: bool = True) -> Iterator[pa.RecordBatch]:
        for b in batches:
            canon = [canonical(t) for t in b.column("text").to_pylist()]
            yield batch({"hash": [digest(c) for c in canon], "canon": canon if keep else [None] * len(canon)}, schema)

    hashes = texts.mapInArrow(lambda b: run(b, False), "hash string, canon string").select("hash")
    shared = settle(hashes.groupBy("hash").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("hash"), "hashes")
    held = texts.mapInArrow(run, "hash string, canon string").join(broadcast_if(shared, shared.count()), "hash", "left_semi")
    distinct = held.groupBy("hash", "canon").agg(F.lit(1).alias("one"))  # equal bytes meet before the shuffle
    return frozenset(x["hash"] for x in distinct.groupBy("hash").agg(F.count(F.lit(1)).alias("n")).where("n > 1").collect())


def groups(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint, group (its least doc_id) and copies (its rows) of every document."""
    clash = clashes(docs)
    schema = pa.schema([("doc_id", pa.int64()), ("fingerprint", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield batch({"doc_id": b.column("doc_id"), "fingerprint": [digest(canonical(t), clash) for t in b.column("text").to_pylist()]}, schema)

    marked = settle(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(run, "doc_id bigint, fingerprint string"), "marked")
    sizes = marked.groupBy("fingerprint").agg(F.min("doc_id").alias("group"), F.count(F.lit(1)).alias("copies"))
    return join_groups(marked, sizes, "fingerprint", "copies", marked.count()).select("doc_id", "fingerprint", "group", "copies")


def placed(docs: DataFrame) -> DataFrame:
    """Documents in descending order of id, in runs: bucket, real, doc_id, text, sorted in each partition.

    Buckets are ranges of ids of about equal size, cut from a histogram; behind each
    stands, as a row that is not real, the document that follows in the next bucket.
    The texts are shuffled once.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text")).withColumn("key", F.coalesce("doc_id", F.lit(-(1 << 63)).cast("bigint")))
    parts = max(2, 2 * docs.rdd.getNumPartitions())
    ends = rows.agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).first()
    lo, hi = ends["lo"] or 0, ends["hi"] or 0
    buckets = 4 * parts
    width = max(1, -(-(hi - lo + 1) // (buckets * CELLS)))
    cell = F.when(F.col("doc_id").isNull(), F.lit(0)).otherwise(F.expr(f"(doc_id - {lo}L) div {width}L") + 1).cast("int")
    counted = rows.groupBy(cell.alias("cell")).agg(F.count(F.lit(1)).alias("n"), F.max("key").alias("head")).orderBy("cell").collect()  # at most buckets * CELLS
    share = max(1.0, sum(x["n"] for x in counted) / buckets)
    of = np.zeros(buckets * CELLS + 2, np.int64)
    heads: dict[int, int] = {}
    held, bucket = 0, 0
    for x in counted:
        if held >= share:
            bucket, held = bucket + 1, 0
        of[x["cell"]] = bucket
        heads[bucket] = x["head"]
        held += x["n"]
    ranges = F.split(F.lit(",".join(map(str, of))), ",").cast("array<int>")
    real = rows.select(F.get(ranges, cell).alias("bucket"), F.lit(1).alias("real"), "key", "doc_id", "text")
    follows = [(b, heads[b - 1] if b else heads[bucket]) for b in heads]
    pairs = spark.createDataFrame(follows, "follower int, key long") if follows else spark.createDataFrame([], "follower int, key long")
    lead = rows.join(F.broadcast(pairs.select("key").distinct()), "key").groupBy("key").agg(F.max(F.struct("text", "doc_id")).alias("x"))
    next_ = pairs.join(lead, "key").select(F.col("follower").alias("bucket"), F.lit(0).alias("real"), "key", "x.doc_id", "x.text")
    return (
        real.unionByName(next_)
        .repartition(parts, "bucket")
        .sortWithinPartitions("bucket", F.desc("real"), F.desc("key"), F.desc("text"))
        .select("bucket", "real", "doc_id", "text")
    )


def compare_edited(docs: DataFrame) -> DataFrame:
    """Fingerprints of every document and of its edited text, whose second half comes from the next document."""
    clash = clashes(docs)
    fields = "doc_id bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    names = [f.split()[0] for f in fields.split(", ")]
    schema = pa.schema([(n, {"bigint": pa.int64(), "string": pa.string(), "double": pa.float64()}[f.split()[1]]) for n, f in zip(names, fields.split(", "), strict=True)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = None  # bucket, doc_id, text, fingerprint of the row above
        for b in batches:
            out: list[tuple] = []
            for bucket, real, key, text in zip(*(b.column(c).to_pylist() for c in ("bucket", "real", "doc_id", "text")), strict=True):
                mark = digest(canonical(text), clash)
                if before and before[0] == bucket:
                    _, own, whole, print_ = before
                    half = len(whole) // 2
                    edited = whole[: len(whole) - half] + text[:half]
                    other = digest(canonical(edited), clash)
                    sha = hashlib.sha256(edited.encode()).hexdigest()
                    out.append((own, len(whole), sha, print_, other, float(other == print_), float(mark == print_)))
                before = (bucket, key, text, mark) if real else None
            if out:
                yield batch(dict(zip(names, map(list, zip(*out, strict=True)), strict=True)), schema)

    return placed(docs).mapInArrow(run, fields)
