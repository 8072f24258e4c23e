"""Language-model scores by deleted interpolation of n-gram estimates.

The probability of a word is a mixture of a uniform share and of the maximum-
likelihood estimates of every order up to ``order``; the mixture weights depend on
a bucket of how often the context was seen, and are learned by expectation-
maximisation on the counts of held-out documents.

Counting moves no text. Tasks pack documents into chunks of about ``CHUNK`` tokens
(held-out documents into chunks of their own) and send, for every range of n-gram
keys, one packed block of the chunk's distinct keys and counts. A range is added up
in one task, of bounded size since there are as many ranges as the corpus needs, and
answers each chunk with the totals of its own keys. Where there are more than
``1 << FAN_BITS`` ranges, blocks travel in hops: a hop adds up a group of chunks over
a wider range and sends what it has on as a chunk would, and answers go back the same
way, so that a block holds hundreds of keys and the number of blocks grows with the
tokens, not with its square. A common n-gram is one key of a chunk, however often it
occurs. Keys are 54-bit hashes beside two bits for the order: of 10**12 distinct
n-grams one in eighteen thousand shares its key, and its count is that of both.

Defined results: a null text is empty and has the end token alone; a null doc_id has
the empty string as its text, so it is held out; repeated rows count each time; an
empty table gives an empty result; without training tokens only the uniform share is
left; other columns are not looked at.
"""

from __future__ import annotations

import zlib
from array import array
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from obscura.llm.common import batch, broadcast_if, release, settle, text_or_empty

ORDER = 2
#: Tokens of a chunk, and distinct keys that one task adds up.
CHUNK = 1_500_000
RANGE_KEYS = 3_000_000
KEY_BITS = 56
#: Bits of a key by which one hop parts the keys.
FAN_BITS = 13
#: Most partitions of a shuffle; a task takes several ranges beyond it.
PARTITIONS = 100_000
#: The token that ends a document and is the context of its first word; no word has a blank.
END = b"\n"
ADDITIVE = 0.1
#: Steps of an octave in which held-out estimates are summed up for the EM.
RESOLUTION = 8
ROUNDS = 100
TOP_BUCKET = 24
_BYTES = pa.binary()


def held_out(doc_id: int | None) -> bool:
    return zlib.crc32(("" if doc_id is None else str(doc_id)).encode()) % 10 == 0


def _squeeze(raw: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(raw)


def _planes(a: np.ndarray, size: int) -> bytes:
    """Little-endian bytes of unsigned numbers, all first bytes first."""
    return a.view(np.uint8).reshape(-1, a.itemsize)[:, :size].T.tobytes()


def _unplanes(raw: bytes, size: int) -> np.ndarray:
    part = np.frombuffer(raw, np.uint8).reshape(size, -1)
    full = np.zeros((part.shape[1], 8), np.uint8)
    full[:, :size] = part.T
    return full.view("<u8").reshape(-1)


def pack_keys(keys: np.ndarray) -> bytes:
    """Sorted distinct keys as differences, in as many bytes as the largest needs."""
    if not len(keys):
        return b"\1"
    steps = np.diff(keys, prepend=np.uint64(0))
    size = max(1, (int(steps.max()).bit_length() + 7) // 8)
    return bytes([size]) + _planes(np.ascontiguousarray(steps), size)


def unpack_keys(raw: bytes) -> np.ndarray:
    return np.cumsum(_unplanes(raw[1:], raw[0]), dtype=np.uint64)


def pack_counts(counts: np.ndarray) -> bytes:
    kind = next(t for t in ("<u1", "<u2", "<u4", "<u8") if not len(counts) or counts.max() <= np.iinfo(t).max)
    return kind.encode() + _squeeze(counts.astype(kind).tobytes())


def unpack_counts(raw: bytes) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(raw[3:]), raw[:3].decode()).astype(np.int64)


CHUNK_FIELDS = pa.schema([("chunk", pa.int64()), ("held", pa.bool_()), ("n_tokens", pa.int64()), ("docs", _BYTES), ("lengths", _BYTES), ("words", _BYTES), ("vocabulary", _BYTES)])
CHUNK_SQL = "chunk bigint, held boolean, n_tokens bigint, docs binary, lengths binary, words binary, vocabulary binary"


def chunks(docs: DataFrame) -> DataFrame:
    """The corpus as chunks of word numbers, written to the shared folder."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, made = TaskContext.get().partitionId(), 0

        class Open:
            def __init__(self) -> None:
                self.number: defaultdict[bytes, int] = defaultdict()
                self.number.default_factory = self.number.__len__
                self.words, self.lengths, self.docs = array("i"), array("i"), []

        def close(o: Open, held: bool) -> pa.RecordBatch:
            words = np.frombuffer(o.words, np.uint32)
            vocabulary = np.fromiter((xxhash.xxh3_64_intdigest(w) for w in o.number), np.uint64, len(o.number))
            ids = "\n".join("" if d is None else str(d) for d in o.docs)
            row = (part << 32 | made, held, len(words), _squeeze(ids.encode()), _squeeze(o.lengths.tobytes()), _squeeze(_planes(words, 4)), vocabulary.tobytes())
            return batch(dict(zip(CHUNK_FIELDS.names, ([x] for x in row), strict=True)), CHUNK_FIELDS)

        open_ = {False: Open(), True: Open()}
        for rows in batches:
            for doc_id, text in zip(rows.column("doc_id").to_pylist(), rows.column("text").to_pylist(), strict=True):
                held = held_out(doc_id)
                o = open_[held]
                found = text.encode().lower().split()
                o.words.extend(map(o.number.__getitem__, found))
                o.words.append(o.number[END])
                o.lengths.append(len(found) + 1)
                o.docs.append(doc_id)
                if len(o.words) >= CHUNK:
                    yield close(o, held)
                    made += 1
                    open_[held] = Open()
        for held, o in open_.items():
            if o.docs:
                yield close(o, held)
                made += 1

    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text"))
    return settle(rows.mapInArrow(run, CHUNK_SQL), "chunks")


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Chunk:
    """A chunk's tokens and their n-gram keys."""

    def __init__(self, row: dict, order: int) -> None:
        un = zstandard.ZstdDecompressor().decompress
        ids = un(row["docs"]).decode()
        self.docs = [None if not d else int(d) for d in ids.split("\n")]
        self.lengths = np.frombuffer(un(row["lengths"]), np.int32).astype(np.int64)
        words = _unplanes(un(row["words"]), 4).astype(np.int64)
        hashes = np.frombuffer(row["vocabulary"], np.uint64)[words]
        self.n, self.order = len(words), order
        self.starts = np.cumsum(self.lengths) - self.lengths
        first = np.repeat(self.starts, self.lengths)
        self.place = np.arange(self.n) - first
        end = np.uint64(xxhash.xxh3_64_intdigest(END))
        self.keys = []
        mask = np.uint64((1 << KEY_BITS) - 4)
        rolled = np.full(self.n, np.uint64(0))
        for k in range(order):  # from the word itself back to the farthest word of its context
            back = hashes if not k else np.where(self.place >= k, np.roll(hashes, k), end)
            rolled = _mix(rolled * np.uint64(0x9E3779B97F4A7C15) + back + np.uint64(k))
            self.keys.append(((rolled >> np.uint64(64 - KEY_BITS)) & mask) | np.uint64(k))

    def distinct(self, counted: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
        """Sorted distinct keys of all orders, how often each occurs, and the place of each token's keys."""
        every = np.concatenate(self.keys)
        if counted:
            keys, counts = np.unique(every, return_counts=True)
            return keys, counts, None
        keys, place = np.unique(every, return_inverse=True)
        return keys, np.zeros(0, np.int64), place.reshape(self.order, self.n)


ASKED = pa.schema([("node", pa.int64()), ("child", pa.int64()), ("keys", _BYTES), ("counts", _BYTES)])
ASKED_SQL = "node bigint, child bigint, keys binary, counts binary"
ANSWER = pa.schema([("child", pa.int64()), ("node", pa.int64()), ("counts", _BYTES), ("v", pa.int64())])
ANSWER_SQL = "child bigint, node bigint, counts binary, v bigint"


def cut(keys: np.ndarray, counts: np.ndarray, child: int, prefix: int, group: int, done: int, step: int, bits: int) -> pa.RecordBatch:
    """The blocks of sorted ``keys``, of which ``done`` bits are known, by their next ``step`` bits.

    A node, which adds up what it is sent, is numbered by the bits of its keys that are
    known and, in the place of the others, by the group of chunks that it serves.
    """
    shift = np.uint64(KEY_BITS - done - step)
    ends = [*np.searchsorted(keys, np.arange(1 << step, dtype=np.uint64) << shift).tolist(), len(keys)]
    rows: list[list] = [[], [], [], []]
    for k, (a, b) in enumerate(zip(ends, ends[1:], strict=False)):
        if a < b:
            node = (prefix << step | k) << (bits - done - step) | group
            for column, x in zip(rows, (node, child, pack_keys(keys[a:b] - (np.uint64(k) << shift)), pack_counts(counts[a:b])), strict=True):
                column.append(x)
    return batch(dict(zip(ASKED.names, rows, strict=True)), ASKED)


def runs(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[list[dict]]:
    """Neighbouring rows of one ``key``."""
    held: list[dict] = []
    for rows in batches:
        for row in rows.to_pylist():
            if held and held[0][key] != row[key]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


def merged(rows: list[dict]) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """Distinct keys of blocks, the place of each block's keys among them, and where blocks end."""
    keys = [unpack_keys(x["keys"]) for x in rows]
    flat, inverse = np.unique(np.concatenate(keys), return_inverse=True)
    return flat, inverse, np.cumsum([len(k) for k in keys]).tolist()


def summed(rows: list[dict], inverse: np.ndarray, n: int) -> np.ndarray:
    return np.bincount(inverse, weights=np.concatenate([unpack_counts(x["counts"]) for x in rows]), minlength=n).astype(np.int64)


def totals(parts: DataFrame, order: int, tokens: int) -> tuple[DataFrame, int]:
    """Answers (child, node, counts) with the training totals of each chunk's keys, in the order of nodes, and the number of distinct words."""
    bits = max(0, (tokens * order // RANGE_KEYS).bit_length())
    hops = max(1, -(-bits // FAN_BITS))
    upto = [bits * k // hops for k in range(hops + 1)]
    tasks = min(1 << bits, PARTITIONS)

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            for row in rows.to_pylist():
                keys, counts, _ = Chunk(row, order).distinct()
                if row["held"]:
                    counts = np.zeros(len(keys), np.int64)
                group = zlib.crc32(str(row["chunk"]).encode()) & ((1 << (bits - upto[1])) - 1)
                yield cut(keys, counts, row["chunk"], 0, group, 0, upto[1], bits)

    def send_on(hop: int):
        done, step = upto[hop], upto[hop + 1] - upto[hop]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for rows in runs(batches, "node"):
                flat, inverse, _ = merged(rows)
                node = rows[0]["node"]
                prefix, group = node >> (bits - done), node & ((1 << (bits - done)) - 1)
                yield cut(flat, summed(rows, inverse, len(flat)), node, prefix, group >> step, done, step, bits)

        return run

    def answers_of(rows: list[dict], found: np.ndarray, ends: list[int], v: int) -> pa.RecordBatch:
        blocks = np.split(found, ends[:-1])
        return batch({"child": [x["child"] for x in rows], "node": [x["node"] for x in rows], "counts": [pack_counts(c) for c in blocks], "v": [v] + [0] * (len(rows) - 1)}, ANSWER)

    def add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in runs(batches, "node"):
            flat, inverse, ends = merged(rows)
            sums = summed(rows, inverse, len(flat))
            yield answers_of(rows, sums[inverse], ends, int(((flat & np.uint64(3)) == 0)[sums > 0].sum()))

    def pass_back(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in runs(batches, "node"):
            blocks = [x for x in rows if x["keys"] is not None]
            sums = np.concatenate([unpack_counts(x["counts"]) for x in rows if x["keys"] is None])
            _, inverse, ends = merged(blocks)
            yield answers_of(blocks, sums[inverse], ends, 0)

    dealt = lambda df, *then: df.repartition(tasks, "node").sortWithinPartitions("node", *then)
    asked, held = parts.mapInArrow(ask, ASKED_SQL), []
    for hop in range(1, hops):
        held.append(settle(asked, "asked"))
        asked = dealt(held[-1], "child").mapInArrow(send_on(hop), ASKED_SQL)
    answers = settle(dealt(asked, "child").mapInArrow(add_up, ANSWER_SQL), "totals")
    v = answers.agg(F.sum("v")).first()[0] or 0
    for blocks in reversed(held):
        known = answers.select(F.col("child").alias("node"), F.col("node").alias("child"), F.lit(None).cast("binary").alias("keys"), "counts")
        back = known.withColumn("first", F.lit(0)).unionByName(blocks.withColumn("first", F.lit(1)))
        passed = settle(dealt(back, "first", "child").drop("first").mapInArrow(pass_back, ANSWER_SQL), "totals")
        release(answers, blocks)
        answers = passed
    return answers, v


class Counted:
    """The counts that a chunk's tokens meet: c[k] of the (k+1)-gram, ctx[k] of its context."""

    def __init__(self, chunk: Chunk, counts: np.ndarray, n_train: int) -> None:
        _, _, place = chunk.distinct(counted=False)
        self.c = [counts[place[k]] for k in range(chunk.order)]
        ends = chunk.starts + chunk.lengths - 1
        documents = self.c[0][ends[0]] if chunk.n else 0  # the end token was seen once for each training document
        self.ctx = [np.full(chunk.n, n_train)]
        for k in range(1, chunk.order):
            self.ctx.append(np.where(chunk.place > 0, np.roll(self.c[k - 1], 1), documents))

    def estimates(self) -> np.ndarray:
        """Maximum-likelihood estimate of every order; 0 in unseen contexts."""
        return np.stack([np.where(x > 0, c / np.maximum(x, 1), 0.0) for c, x in zip(self.c, self.ctx, strict=True)])

    def buckets(self) -> np.ndarray:
        """Bucket of the longest context that was seen, by powers of two of its count."""
        out = np.zeros(len(self.c[0]), np.int64)
        for k in range(1, len(self.c)):
            seen = self.ctx[k] > 0
            level = np.minimum(np.log2(np.maximum(self.ctx[k], 1)).astype(np.int64), TOP_BUCKET - 1)
            out = np.where(seen, 1 + (k - 1) * TOP_BUCKET + level, out)
        return out


def _with_answers(parts: DataFrame, answers: DataFrame, run, fields: str) -> DataFrame:
    """``run(chunk row, counts)`` of every chunk with the totals of its keys, in key order."""
    empty = F.lit(None).cast("binary")
    data = parts.select(*parts.columns, F.lit(-1).cast("bigint").alias("node"), empty.alias("counts"))
    sent = answers.select(F.col("child").alias("chunk"), *(F.lit(None).cast(t).alias(n) for n, t in parts.dtypes if n != "chunk"), "node", "counts")
    pieces = max(2, min(PARTITIONS, parts.count()))

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head, counts = None, []
        for rows in batches:
            for row in rows.to_pylist():
                if row["node"] < 0:
                    if head:
                        yield from run(head, np.concatenate(counts))
                    head, counts = row, []
                elif head and head["chunk"] == row["chunk"]:
                    counts.append(unpack_counts(row["counts"]))
        if head:
            yield from run(head, np.concatenate(counts))

    joined = data.unionByName(sent).repartition(pieces, "chunk").sortWithinPartitions("chunk", "node")
    return joined.mapInArrow(stream, fields)


def learn(cells: np.ndarray, order: int, uniform: float) -> dict[int, np.ndarray]:
    """Mixture weights of each bucket by EM over rows (bucket, n, sums of the estimates)."""
    out = {}
    for b in np.unique(cells[:, 0]):
        mine = cells[cells[:, 0] == b]
        n = mine[:, 1]
        f = np.column_stack([np.full(len(mine), uniform), mine[:, 2:] / n[:, None]])
        w = np.full(order + 1, 1 / (order + 1))
        for _ in range(ROUNDS):
            share = f * w
            share /= np.maximum(share.sum(1, keepdims=True), 1e-300)
            new = n @ share / n.sum()
            done = np.abs(new - w).max() < 1e-7
            w = new
            if done:
                break
        w = np.maximum(w, 1e-6)  # so that no document has probability zero
        out[int(b)] = w / w.sum()
    return out


class Model:
    """What the training documents gave: counts of the corpus and mixture weights."""

    def __init__(self, order: int, n_train: int, v: int, weights: dict[int, np.ndarray]) -> None:
        self.order, self.n_train, self.v = order, n_train, v
        pooled = np.mean(list(weights.values()), axis=0) if weights else np.full(order + 1, 1 / (order + 1))
        self.weights = np.tile(pooled, (2 + (order - 1) * TOP_BUCKET, 1))
        for b, w in weights.items():
            self.weights[b] = w

    @property
    def uniform(self) -> float:
        return 1 / (self.v + 1)


def train(docs: DataFrame, order: int = ORDER) -> tuple[Model, DataFrame, DataFrame]:
    """The model, and the chunks and answers by which every document can be scored."""
    if not 1 <= order <= 4:
        raise ValueError("order must be 1 to 4")
    parts = chunks(docs)
    sums = parts.agg(F.sum("n_tokens").alias("all"), F.sum(F.when(~F.col("held"), F.col("n_tokens"))).alias("train")).first()
    n_train = sums["train"] or 0
    answers, v = totals(parts, order, sums["all"] or 0)
    names = [f"f{k}" for k in range(order)]
    schema = pa.schema([("cell", pa.string()), ("bucket", pa.int64()), ("n", pa.int64()), *((x, pa.float64()) for x in names)])

    def held(row: dict, counts: np.ndarray) -> Iterator[pa.RecordBatch]:
        met = Counted(Chunk(row, order), counts, n_train)
        f, b = met.estimates(), met.buckets()
        with np.errstate(divide="ignore"):
            steps = np.where(f > 0, np.round(np.log2(f) * RESOLUTION), 1).astype(np.int64)
        cells, where = np.unique(np.vstack([b, steps]), axis=1, return_inverse=True)
        where = where.reshape(-1)
        columns = {"cell": [",".join(map(str, c)) for c in cells.T.tolist()], "bucket": pa.array(cells[0]), "n": pa.array(np.bincount(where))}
        yield batch(columns | {x: pa.array(np.bincount(where, weights=f[k])) for k, x in enumerate(names)}, schema)

    small = parts.where("held")
    fields = "cell string, bucket bigint, n bigint, " + ", ".join(f"{x} double" for x in names)
    chunk = broadcast_if(small.select(F.col("chunk").alias("child")), small.count())
    met = _with_answers(small, answers.join(chunk, "child", "left_semi"), held, fields)
    cells = met.groupBy("cell").agg(F.first("bucket").alias("bucket"), F.sum("n").alias("n"), *(F.sum(x).alias(x) for x in names)).collect()  # cells, not tokens
    table = np.array([[x["bucket"], x["n"], *(x[f] for f in names)] for x in sorted(cells, key=lambda x: x["cell"])], float).reshape(-1, 2 + order)
    return Model(order, n_train, v, learn(table, order, 1 / (v + 1))), parts, answers


def score(model: Model, parts: DataFrame, answers: DataFrame) -> DataFrame:
    """Scores of every document of the chunks."""
    fields = "doc_id bigint, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double"
    kinds = {"bigint": pa.int64(), "boolean": pa.bool_(), "double": pa.float64()}
    schema = pa.schema([(n, kinds[t]) for n, t in (f.split() for f in fields.split(", "))])

    def run(row: dict, counts: np.ndarray) -> Iterator[pa.RecordBatch]:
        chunk = Chunk(row, model.order)
        met = Counted(chunk, counts, model.n_train)
        w = model.weights[met.buckets()]
        p = w[:, 0] * model.uniform + (w[:, 1:].T * met.estimates()).sum(0)
        add = lambda x: np.add.reduceat(x, chunk.starts)
        base = np.log10((met.c[0] + ADDITIVE) / (model.n_train + ADDITIVE * (model.v + 1)))
        n = len(chunk.docs)
        yield batch(
            {
                "doc_id": chunk.docs,
                "held_out": [row["held"]] * n,
                "n_tokens": pa.array(chunk.lengths),
                "n_known": pa.array(add((met.c[0] > 0).astype(np.int64))),
                "train_tokens": [model.n_train] * n,
                "base_score": pa.array(add(base)),
                "score": pa.array(add(np.log10(p))),
            },
            schema,
        )

    return _with_answers(parts, answers, run, fields)


def score_all(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """Learn from the training documents, score all."""
    return score(*train(docs, order))
