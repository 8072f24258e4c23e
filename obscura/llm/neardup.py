"""N-gram Jaccard join with Bayesian pruning of candidates.

A text is the set of its five-word shingles (all its words, if it has fewer). Texts
of equal sets are one class, kept once. Classes whose MinHash values agree on all of
some band are candidates; they are compared inside one task for each component of
candidates, over a few MinHash values at a time: a pair is dropped as soon as the
posterior probability (uniform prior) that its similarity reaches the threshold
falls below ``TOLERANCE``, or if it shares no band; what remains is verified exactly
on the shingle sets. Components above ``BLOCK`` classes are cut into blocks, classes
of one least neighbour together; every pair of blocks that share a band is a task of
its own, so that no candidate is left out and no task is unbounded. No pair is ever a
row: a task returns, for each class, how many documents it is linked to and a root it
shares with its links.

A pair at the threshold is missed by all bands with probability (1 - 0.8^5)^32, three
in a million; more similar pairs far less often.

Defined results: a null text is empty; texts without a word are linked to nothing,
not even to each other; copies are links of each other; rows that share a doc_id
are judged by their own text; a null doc_id counts as the least id; an empty table
gives an empty result; other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, StructField, StructType

from obscura.llm.common import BLANKS, batch, broadcast_if, join_groups, release, settle, text_or_empty

WORDS = 5
THRESHOLD = 0.8
BANDS, ROWS = 32, 5
HASHES = BANDS * ROWS
#: MinHash values compared between two looks at the posterior.
STEP = 32
TOLERANCE = 1e-9
#: Classes of a component, or of each of two blocks, that one task compares.
BLOCK = 2000
#: Words whose hashes a worker remembers before it starts anew.
CACHE = 500_000
NO_ID = -(1 << 63)

_rng = np.random.default_rng(20)
_ODD = _rng.integers(0, 1 << 31, HASHES, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
_FLIP = _rng.integers(0, 1 << 32, HASHES, dtype=np.uint32)
_KNOWN: dict[bytes, int] = {}


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingles(texts: list[str], width: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(values, ends): sorted distinct shingle hashes of each text, one text after the other."""
    if len(_KNOWN) > CACHE:
        _KNOWN.clear()
    flat: list[bytes] = []
    sizes = []
    for t in texts:
        found = t.encode().split()
        flat += found
        sizes.append(len(found))
    hashed = list(map(_KNOWN.get, flat))
    if None in hashed:
        for w in {w for w, h in zip(flat, hashed, strict=True) if h is None}:
            _KNOWN[w] = xxhash.xxh3_64_intdigest(w)
        hashed = list(map(_KNOWN.__getitem__, flat))
    n = np.array(sizes, np.int64)
    h = np.array(hashed, np.uint64)
    doc = np.repeat(np.arange(len(n)), n)
    left = np.repeat(np.cumsum(n), n) - np.arange(len(h))  # words from here to the end of the text
    rolled = np.zeros(len(h), np.uint64)
    for k in range(width):
        ahead = np.roll(h, -k)
        rolled = np.where(left > k, _mix(rolled * np.uint64(0x9E3779B97F4A7C15) + ahead + np.uint64(k + 1)), rolled)
    start = np.arange(len(h)) == np.repeat(np.cumsum(n) - n, n)
    use = (left >= width) | start & (np.repeat(n, n) < width)
    rolled, doc = rolled[use], doc[use]
    order = np.lexsort((rolled, doc))
    rolled, doc = rolled[order], doc[order]
    first = np.ones(len(rolled), bool)
    first[1:] = (rolled[1:] != rolled[:-1]) | (doc[1:] != doc[:-1])
    return rolled[first], np.cumsum(np.bincount(doc[first], minlength=len(n)))


def minhash(values: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """MinHash values, a row for each text; texts without shingles have the largest value throughout."""
    out = np.full((len(ends), HASHES), np.uint32(0xFFFFFFFF))
    starts = np.concatenate([[0], ends[:-1]])
    full = np.flatnonzero(ends > starts)
    if len(full):
        short = (values >> np.uint64(32)).astype(np.uint32)
        for k in range(HASHES):
            out[full, k] = np.minimum.reduceat((short ^ _FLIP[k]) * _ODD[k], starts[full])
    return out


def bands(sig: np.ndarray) -> np.ndarray:
    """A 64-bit key for each band of each row."""
    keys = np.zeros((len(sig), BANDS), np.uint64)
    for r in range(ROWS):
        keys = _mix(keys + sig[:, r::ROWS].astype(np.uint64) + np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return keys.view(np.int64)


def least_matches(threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> dict[int, int]:
    """For each number of compared values, the fewest matches with which a pair may still reach the threshold.

    With a uniform prior, m matches among n values leave a Beta(m + 1, n - m + 1)
    posterior; its mass above the threshold is a binomial sum.
    """
    out = {}
    for n in range(STEP, HASHES + 1, STEP):
        for m in range(n + 1):
            if sum(comb(n + 1, j) * threshold**j * (1 - threshold) ** (n + 1 - j) for j in range(m + 1)) >= tolerance:
                out[n] = m
                break
    return out


def survivors(sig: np.ndarray, a: np.ndarray, b: np.ndarray, same: bool) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of rows a x b (a < b if ``same``) that share a band and that no look at the posterior drops."""
    need = least_matches()
    keys = bands(sig)
    left, right = [], []
    for at in range(0, len(a), 128):
        rows = a[at : at + 128]
        match = np.zeros((len(rows), len(b)), np.uint8)
        for k in range(STEP):
            match += sig[rows, k][:, None] == sig[b, k][None, :]
        ok = match >= need[STEP]
        if same:
            ok &= rows[:, None] < b[None, :]
        x, y = np.nonzero(ok)
        near = np.zeros(len(x), bool)
        for part in range(0, len(x), 100_000):
            p = slice(part, part + 100_000)
            near[p] = (keys[rows[x[p]]] == keys[b[y[p]]]).any(1)
        x, y = x[near], y[near]
        count = match[x, y].astype(np.int64)
        x, y = rows[x], b[y]
        for n in range(2 * STEP, HASHES + 1, STEP):
            for part in range(0, len(x), 100_000):
                p = slice(part, part + 100_000)
                count[p] += (sig[x[p], n - STEP : n] == sig[y[p], n - STEP : n]).sum(1)
            keep = count >= need[n]
            x, y, count = x[keep], y[keep], count[keep]
        left.append(x)
        right.append(y)
    return np.concatenate(left), np.concatenate(right)


def overlap(sets: list[np.ndarray], x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Exact sizes of the intersections of the pairs."""
    members = np.unique(np.concatenate([x, y]))
    if len(x) <= 8 * len(members):
        return np.array([len(np.intersect1d(sets[i], sets[j], assume_unique=True)) for i, j in zip(x.tolist(), y.tolist(), strict=True)], np.int64)
    # many pairs among few sets: incidence matrices over the shingles that two sets share
    rows = np.repeat(np.arange(len(members)), [len(sets[i]) for i in members])
    _, ids, counts = np.unique(np.concatenate([sets[i] for i in members]), return_inverse=True, return_counts=True)
    shared = counts[ids] > 1
    rows, ids = rows[shared], np.unique(ids[shared], return_inverse=True)[1]
    both = np.zeros((len(members), len(members)), np.float32)
    order = np.argsort(ids, kind="stable")
    rows, ids = rows[order], ids[order]
    for at in range(0, int(ids[-1]) + 1 if len(ids) else 0, 2048):
        lo, hi = np.searchsorted(ids, [at, at + 2048])
        m = np.zeros((len(members), 2048), np.float32)
        m[rows[lo:hi], ids[lo:hi] - at] = 1
        both += m @ m.T
    return both[np.searchsorted(members, x), np.searchsorted(members, y)].astype(np.int64)


def links(sets: list[np.ndarray], sig: np.ndarray, a: np.ndarray, b: np.ndarray, same: bool, threshold: float = THRESHOLD) -> tuple[np.ndarray, np.ndarray]:
    """The verified pairs."""
    x, y = survivors(sig, a, b, same)
    if not len(x):
        return x, y
    t = Fraction(str(threshold))
    size = np.array([len(s) for s in sets], np.int64)
    inter = overlap(sets, x, y)
    ok = inter * t.denominator >= t.numerator * (size[x] + size[y] - inter)
    return x[ok], y[ok]


def roots(n: int, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """The least row of each row's component."""
    label = np.arange(n)
    while True:
        new = label.copy()
        np.minimum.at(new, x, label[y])
        np.minimum.at(new, y, label[x])
        new = new[new]
        if (new == label).all():
            return label
        label = new


def components(near: DataFrame) -> DataFrame:
    """(node, root): each node with the least node of its component.

    ``near`` has a node ``a`` and ``bs``, nodes below it that it is joined to, few for
    each. Every node's neighbours are first tied to the least of them, which leaves an
    edge a node and those between such neighbours; then large-star and small-star
    rounds alternate, which never add edges, until all trees are stars.
    """
    low = near.select("a", F.array_min("bs").alias("m"), "bs")
    rest = low.select(F.explode(F.filter("bs", lambda b: b != F.col("m"))).alias("a"), F.col("m").alias("b"))
    edges = settle(low.select("a", F.col("m").alias("b")).union(rest).distinct(), "edges")
    while True:
        least = edges.groupBy("a").agg(F.min("b").alias("m"), F.count(F.lit(1)).alias("n"))
        over = least.select(F.col("a").alias("b"), "m")
        raised = settle(edges.join(over, "b", "left").select("a", F.coalesce("m", "b").alias("b")).distinct(), "large")
        found = raised.groupBy("a").agg(F.min("b").alias("m"), F.count(F.lit(1)).alias("n"))
        many = raised.join(found.where("n > 1"), "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        lowered = settle(found.select("a", F.col("m").alias("b")).union(many).distinct(), "small")
        stars = lowered.join(lowered.select(F.col("a").alias("b")), "b", "left_semi").isEmpty()
        release(edges, raised)
        edges = lowered
        if stars and lowered.groupBy("a").count().where("count > 1").isEmpty():
            roots_ = edges.select("b").distinct()
            return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).union(roots_.select(F.col("b").alias("node"), F.col("b").alias("root")))


def keyed(docs: DataFrame) -> DataFrame:
    """key, digest, n_shingles and bands of every document, written to the shared folder."""
    schema = pa.schema([("key", pa.int64()), ("digest", pa.binary()), ("n_shingles", pa.int64()), ("bands", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            values, ends = shingles(rows.column("text").to_pylist())
            starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)
            raw = memoryview(values.tobytes())
            digests = [xxhash.xxh3_128_digest(raw[8 * a : 8 * b]) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
            keys = bands(minhash(values, ends))
            offsets = np.arange(len(keys) + 1, dtype=np.int32) * BANDS
            yield batch({"key": rows.column("key"), "digest": digests, "n_shingles": pa.array(ends - starts), "bands": pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys.reshape(-1)))}, schema)

    rows = docs.select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID)).alias("key"), text_or_empty().alias("text"))
    return settle(rows.mapInArrow(run, "key bigint, digest binary, n_shingles bigint, bands array<bigint>"), "bands")


def compared(docs: DataFrame, flagged: DataFrame, pairs: DataFrame) -> DataFrame:
    """(digest, root, links) of each task, a pair (comp, one, two) of blocks of the flagged classes (digest, rep, size, comp, block)."""
    sets = pa.schema([("rep", pa.int64()), ("own", pa.binary()), ("values", pa.binary())])
    out = pa.schema([("digest", pa.binary()), ("root", pa.binary()), ("links", pa.int64())])

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            values, ends = shingles(rows.column("text").to_pylist())
            starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)
            cut = [values[a:b].tobytes() for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
            yield batch({"rep": rows.column("rep"), "own": [xxhash.xxh3_128_digest(c) for c in cut], "values": cut}, sets)

    def compare(members: list[dict]) -> pa.RecordBatch:
        found = [np.frombuffer(m["values"], np.uint64) for m in members]
        sig = minhash(np.concatenate(found), np.cumsum([len(s) for s in found]))
        block = np.array([m["block"] for m in members])
        one, two = members[0]["one"], members[0]["two"]
        x, y = links(found, sig, np.flatnonzero(block == one), np.flatnonzero(block == two), one == two)
        size = np.array([m["size"] for m in members], np.int64)
        weight = np.bincount(x, size[y], len(members)) + np.bincount(y, size[x], len(members))
        digests = [m["digest"] for m in members]
        return batch({"digest": digests, "root": [digests[r] for r in roots(len(members), x, y)], "links": pa.array(weight.astype(np.int64))}, out)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []
        for rows in batches:
            for row in rows.to_pylist():
                if held and (held[0]["comp"], held[0]["one"], held[0]["two"]) != (row["comp"], row["one"], row["two"]):
                    yield compare(held)
                    held = []
                held.append(row)
        if held:
            yield compare(held)

    reps = flagged.select("rep").distinct()
    texts = docs.select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID)).alias("rep"), text_or_empty().alias("text")).join(broadcast_if(reps, flagged.count()), "rep")
    held = texts.mapInArrow(fetch, "rep bigint, own binary, values binary")
    members = flagged.join(held, (flagged["rep"] == held["rep"]) & (flagged["digest"] == held["own"])).select("digest", "size", "comp", "block", "values").dropDuplicates(["digest"])
    both = pairs.select("comp", "one", "two", F.col("one").alias("block")).union(pairs.where("one <> two").select("comp", "one", "two", F.col("two").alias("block")))
    tasks = members.join(both, ["comp", "block"]).select("comp", "one", "two", "block", "digest", "size", "values")
    parts = max(2, docs.rdd.getNumPartitions())
    return tasks.repartition(parts, "comp", "one", "two").sortWithinPartitions("comp", "one", "two", "digest").mapInArrow(run, "digest binary, root binary, links bigint")


def blocks(members: DataFrame, spread: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The block of each member (digest, comp, m, ...) and the pairs of blocks (comp, one, two) that share a band.

    Members of one least neighbour ``m`` stay together as far as ``BLOCK`` allows;
    the running number needs one row for each such group of a component.
    """
    groups = members.groupBy("comp", "m").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("comp").orderBy("m")
    first = F.floor((F.sum("n").over(w) - F.col("n")) / BLOCK)
    at = groups.select("comp", "m", first.alias("first"), F.ceil(F.col("n") / BLOCK).alias("wide"))
    placed = members.join(at, ["comp", "m"]).withColumn("block", (F.col("first") + F.pmod(F.xxhash64("digest"), F.col("wide"))).cast("int")).drop("m", "first", "wide")
    placed = settle(placed, "placed")
    own = placed.select("comp", F.col("block").alias("one"), F.col("block").alias("two")).distinct()
    cut = placed.join(own.where("one > 0").select("comp").distinct(), "comp", "left_semi").select("digest", "comp", "block")
    held = spread.join(cut, "digest").groupBy("band", "comp").agg(F.sort_array(F.collect_set("block")).alias("x")).where(F.size("x") > 1)
    met = held.select("comp", F.posexplode("x").alias("k", "one"), "x").select("comp", "one", F.explode(F.slice("x", F.col("k") + 2, F.size("x"))).alias("two"))
    return placed, settle(own.union(met.distinct()), "pairs")


def grouped(docs: DataFrame, marked: DataFrame) -> DataFrame:
    """digest, rep (its least key), class (the least key of its class), root, n_links and copies of every shingle set.

    ``marked`` is ``keyed(docs)``. A class is the sets of one root.
    """
    some = marked.where("n_shingles > 0")
    kept = settle(some.groupBy("digest").agg(F.min("key").alias("rep"), F.count(F.lit(1)).alias("size"), F.first("bands").alias("bands")), "classes")
    spread = kept.select("digest", F.explode("bands").alias("band"))
    shared = settle(spread.groupBy("band").agg(F.min("digest").alias("b"), F.count(F.lit(1)).alias("n")).where("n > 1").select("band", "b"), "shared")
    met = spread.join(broadcast_if(shared, shared.count()), "band")
    near = settle(met.where("digest <> b").groupBy(F.col("digest").alias("a")).agg(F.collect_set("b").alias("bs")), "near")  # at most one for each band
    comps = components(near)
    low = near.select(F.col("a").alias("node"), F.array_min("bs").alias("m"))
    members = comps.join(low, "node", "left").join(kept.select(F.col("digest").alias("node"), "rep", "size"), "node")
    named = members.select(F.col("node").alias("digest"), "rep", "size", F.col("root").alias("comp"), F.coalesce("m", "node").alias("m"))
    flagged, pairs = blocks(named, met.select("digest", "band"))
    found = settle(compared(docs, flagged, pairs), "links")
    if pairs.where("one > 0").isEmpty():
        top = found.select(F.col("digest").alias("node"), "root")
    else:
        tied = found.where("digest <> root").select(F.greatest("digest", "root").alias("a"), F.least("digest", "root").alias("b"))
        top = components(tied.groupBy("a").agg(F.collect_set("b").alias("bs")))
        alone = found.select(F.col("digest").alias("node")).distinct().join(top, "node", "left_anti")
        top = top.unionByName(alone.withColumn("root", F.col("node")))
    linked = found.groupBy("digest").agg(F.sum("links").alias("links"))
    ids = kept.select("digest", "rep", "size")
    least = top.join(ids.select(F.col("digest").alias("node"), "rep"), "node").groupBy("root").agg(F.min("rep").alias("class"))
    known = linked.join(top.select(F.col("node").alias("digest"), "root"), "digest").join(least, "root").select("digest", "links", "class", "root")
    return ids.join(known, "digest", "left").select(
        "digest", "rep", F.coalesce("class", "rep").alias("class"), F.coalesce("root", "digest").alias("root"),
        (F.coalesce("links", F.lit(0)) + F.col("size") - 1).alias("n_links"), F.col("size").alias("copies"),
    )


def classes(docs: DataFrame) -> DataFrame:
    """doc_id, class_id (the least doc_id of its class), n_links and copies of every document.

    A class is a component of links; ``n_links`` counts the documents that are linked
    to this one, its copies included.
    """
    marked = keyed(docs)
    some, full = marked.where("n_shingles > 0"), grouped(docs, marked)
    real = lambda c: F.when(F.col(c) != NO_ID, F.col(c))
    full = settle(full, "grouped")
    mine = join_groups(some.select("key", "digest"), full, "digest", "copies", some.count()).select(real("key").alias("doc_id"), real("class").alias("class_id"), "n_links", "copies")
    lone = marked.where("n_shingles = 0").select(real("key").alias("doc_id"), real("key").alias("class_id"), F.lit(0).cast("bigint").alias("n_links"), F.lit(1).cast("bigint").alias("copies"))
    return mine.unionByName(lone)


def digested(rows: DataFrame) -> DataFrame:
    """``rows`` and ``__near_own``, the digest of the shingle set of each."""
    place = rows.columns.index("__near_text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            values, ends = shingles(b.column(place).to_pylist())
            starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)
            raw = memoryview(values.tobytes())
            own = [xxhash.xxh3_128_digest(raw[8 * x : 8 * y]) for x, y in zip(starts.tolist(), ends.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(own, pa.binary())], names=[*b.schema.names, "__near_own"])

    return rows.mapInArrow(run, StructType([*rows.schema.fields, StructField("__near_own", BinaryType())]))


def deduplicated(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` with one document of each class, and every one without a word.

    The document is one of the class id whose own shingle set is in the class: an id,
    or its absence, may belong to documents of several classes. Of such rows of one
    id and one shingle set the least text stays, then the least hash of the row.
    """
    found = grouped(docs, keyed(docs)).groupBy("root").agg(F.min(F.struct("rep", "digest")).alias("c"))
    chosen = found.select(F.col("c.rep").alias("__near_id"), F.col("c.digest").alias("__near_own"))
    rows = docs.withColumn("__near_id", F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID))).withColumn("__near_text", text_or_empty())
    wordless = F.btrim("__near_text", F.lit(BLANKS)) == ""
    both = ["__near_id", "__near_own"]
    held = digested(rows.where(~wordless)).join(chosen, both, "left_semi")
    plain = [c for c, t in docs.dtypes if not t.startswith(("map", "array", "struct", "variant"))]
    order = F.struct("__near_text", F.xxhash64(*plain))
    one = held.groupBy(*both).agg(F.min_by(F.struct(*docs.columns), order).alias("row")).select("row.*")
    return one.unionByName(rows.where(wordless).select(*docs.columns))
