"""Token ids of documents in binary shards, in ascending order of doc_id.

Documents are range-partitioned by id; each task encodes its texts, appends an end
id to each document and writes shards under the shared folder. A shard is written
under a name of its attempt and moved into place whole, so that a repeated task
replaces it by the same bytes. The list of shards is a Parquet table.

File layout, little-endian: the magic bytes, then five 64-bit numbers (documents,
ids, blocks, words, ids of a block), doc_ids as int64, a byte for each that is 1
where doc_id is null, the running end of each document as int64, the first word of
each block and the end as int64, and the Simple-8b words.

Defined results: a null text is an empty document, which holds the end id alone; a
null doc_id sorts first; rows that share a doc_id are ordered by text; an empty
table gives no shard and no row; other columns of any name are not looked at.
"""

from __future__ import annotations

import re
import uuid
import zlib
from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from obscura.llm import simple8b
from obscura.llm.common import batch, shared_dir, text_or_empty

#: Magic bytes of a shard. Fixed value of the format.
MAGIC = b"OBSTOK01"
#: Ids after which a shard is closed; bounds what a task holds.
SHARD_IDS = 4_000_000
#: Pieces that a worker remembers before it starts anew.
CACHE = 900_000
END_ID = 0

_LONE_SPACE = re.compile(r"(?<=\S) (?=\S)")
#: Letters of the Latin blocks, then ASCII marks.
_SIMPLE = re.compile("([A-Za-z\u00c0-\u024f]+)([!-/:-@\\[-`{-~]*)")
_PIECES: dict[str, tuple] = {}


class PieceEncoder:
    """Encodes texts by pieces that no pre-token crosses, each encoded once by the library.

    The byte-level pattern never joins a single space to what stands before it, and
    a single line feed between two other characters is a token of its own; so a
    text may be cut before either. Texts with other runs of white space are cut only
    at lone spaces. Texts that hold one of the tokenizer's added tokens, which it finds
    before it splits anything, are encoded whole by the library.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.added = [t.content for t in self.tok.get_added_tokens_decoder().values() if t.content]
        self.known: dict[str, bytes] = {}
        self.marks: dict[str, bytes] = {}
        self.wide: dict[str, bytes] = {}  # pieces with white space inside, of texts that are cut at lone spaces only
        self.feed = self._ids(["\n"])[0]
        plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
        shown = {b: chr(b) for b in plain}  # how the byte-level alphabet shows a byte
        shown |= {b: chr(256 + k) for k, b in enumerate(b for b in range(256) if b not in shown)}
        self.shown = [shown[b] for b in range(256)]
        self.tok.model._resize_cache(0)  # no piece is asked for twice, so the library need not remember any
        self.tokenize = self.tok.model.tokenize
        self.four = np.arange(self.tok.get_vocab_size(True), dtype="<u4").tobytes()
        self.four = [self.four[k : k + 4] for k in range(0, len(self.four), 4)]

    def _ids(self, texts: list[str]) -> list[bytes]:
        found = self.tok.encode_batch_fast(texts, add_special_tokens=False)
        return [np.array(e.ids, np.uint32).tobytes() for e in found]

    def _word(self, text: str, space: str = "") -> bytes:
        """Ids of one pre-token, behind a space if there is one, by the model alone."""
        shown = text if text.isascii() else "".join([self.shown[b] for b in text.encode()])
        found = self.tokenize(space + shown)
        if len(found) == 1:
            return self.four[found[0].id]
        four = self.four
        return b"".join([four[t.id] for t in found])

    def _learn(self, pieces: list[str]) -> set[str]:
        """Ids of pieces that follow a space, or begin with a line feed; returns those that are not ``whole``, which stay unknown.

        A piece of letters and marks behind them is two pre-tokens, which are known apart.
        """
        known, marks, rest, space = self.known, self.marks, [], self.shown[32]
        for p in pieces:
            if p.isascii() and p.isalpha():
                known[p] = self._word(p, space)
                continue
            fed = p[:1] == "\n"
            m = _SIMPLE.fullmatch(p, 1 if fed else 0)
            if not m or not m[1].isalpha():
                rest.append(p)
                continue
            word, mark = m[1], m[2]
            if fed:
                ids = self.feed + self._word(word)
            else:
                ids = known.get(word)
                if ids is None:
                    ids = known[word] = self._word(word, space)
            if mark:
                if mark not in marks:
                    marks[mark] = self._word(mark)
                ids += marks[mark]
            known[p] = ids
        odd = {p for p in rest if not whole(p[1:] if p[:1] == "\n" else p)}
        self._ask([p for p in rest if p not in odd], known)
        return odd

    def _ask(self, pieces: list[str], into: dict[str, bytes]) -> None:
        """Ids of pieces by the library."""
        for at in range(0, len(pieces), 20_000):
            part = pieces[at : at + 20_000]
            into.update(zip(part, self._ids([p if p[:1] == "\n" else " " + p for p in part]), strict=True))

    def _spaced(self, texts: list[str]) -> list[bytes]:
        """The ids of texts that are cut at lone spaces only, or not at all if they hold an added token."""
        cut = [[t] if any(x in t for x in self.added) else _LONE_SPACE.split(t) for t in texts]
        wide = self.wide
        new = {p for pieces in cut for p in pieces[1:] if p not in self.known and p not in wide}
        self._ask([p for p in new if not whole(p)], wide)
        self._learn([p for p in new if p not in wide])
        heads = self._ids([pieces[0] for pieces in cut])
        return [h + b"".join([self.known[p] if p in self.known else wide[p] for p in pieces[1:]]) for h, pieces in zip(heads, cut, strict=True)]

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as little-endian unsigned 32-bit integers.

        Only pieces that are ``whole`` are known, so a text all of whose pieces are known is
        not looked through for other white space.
        """
        for held, most in ((self.known, CACHE), (self.marks, CACHE // 10), (self.wide, CACHE // 10)):
            if len(held) > most:
                held.clear()
        heads, flat, ends, slow = [], [], [], set()
        for k, text in enumerate(texts):
            if "\n\n" in text or "  " in text or any(x in text for x in self.added):
                slow.add(k)
                heads.append("")
            else:
                pieces = text.replace("\n", " \n").split(" ")
                if text and not whole(pieces[0]):
                    slow.add(k)
                    heads.append("")
                else:
                    heads.append(pieces[0])
                    flat += pieces[1:]
            ends.append(len(flat))
        found = list(map(self.known.get, flat))
        if None in found:
            holes = [i for i, f in enumerate(found) if f is None]
            odd = self._learn(list({flat[i] for i in holes}))
            if odd:
                slow.update(bisect_right(ends, i) for i in holes if flat[i] in odd)
            for i in holes:
                found[i] = self.known.get(flat[i])
        at, out = 0, []
        for k, (head, end) in enumerate(zip(self._ids(heads), ends, strict=True)):
            out.append(b"" if k in slow else head + b"".join(found[at:end]))
            at = end
        if slow:
            rows = sorted(slow)
            for k, ids in zip(rows, self._spaced([texts[k] for k in rows]), strict=True):
                out[k] = ids
        return out


def whole(piece: str) -> bool:
    """Whether a piece has characters, none of them white space."""
    return piece.split() == [piece]


def encoder(path: str) -> PieceEncoder:
    """One encoder for each worker process and file."""
    if path not in _PIECES:
        _PIECES[path] = PieceEncoder(path)
    return _PIECES[path]


def pack(doc_ids: list[int | None], ends: np.ndarray, ids: np.ndarray) -> bytes:
    words, offsets = simple8b.encode(ids)
    head = np.array([len(doc_ids), len(ids), len(offsets) - 1, len(words), simple8b.BLOCK], "<i8")
    keys = np.array([0 if d is None else d for d in doc_ids], "<i8")
    nulls = np.array([d is None for d in doc_ids], np.uint8)
    return b"".join([MAGIC, head.tobytes(), keys.tobytes(), nulls.tobytes(), ends.astype("<i8").tobytes(), offsets.astype("<i8").tobytes(), words.astype("<u8").tobytes()])


def unpack(data: bytes) -> tuple[list[int | None], np.ndarray, np.ndarray]:
    """(doc_ids, ends, ids) of a shard."""
    if data[: len(MAGIC)] != MAGIC:
        raise ValueError("not a token shard")
    at = len(MAGIC)
    docs, n, blocks, words, _ = np.frombuffer(data, "<i8", 5, at)
    at += 40
    keys = np.frombuffer(data, "<i8", docs, at)
    at += 8 * docs
    nulls = np.frombuffer(data, np.uint8, docs, at)
    at += docs
    ends = np.frombuffer(data, "<i8", docs, at)
    at += 8 * docs
    offsets = np.frombuffer(data, "<i8", blocks + 1, at)
    at += 8 * (blocks + 1)
    ids = simple8b.decode(np.frombuffer(data, "<u8", words, at), offsets, int(n))
    return [None if z else int(k) for k, z in zip(keys, nulls, strict=True)], ends, ids


def write_shards(docs: DataFrame, tokenizer: str, folder: str, end_id: int = END_ID, partitions: int | None = None) -> DataFrame:
    """Write the shards under ``folder``; the table of shards: part, seq, path, n_docs, n_ids."""
    spark = docs.sparkSession
    parts = partitions or max(2, 2 * docs.rdd.getNumPartitions())
    ordered = (
        docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_or_empty().alias("text"))
        .repartitionByRange(parts, F.col("doc_id").asc_nulls_first())
        .sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    )
    schema = pa.schema([("part", pa.int32()), ("seq", pa.int32()), ("path", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(folder)
        store.create_dir(f"{root}/shards", recursive=True)
        part, seq = TaskContext.get().partitionId(), 0
        tok, end = encoder(tokenizer), np.array([end_id], "<u4").tobytes()
        keys: list[int | None] = []
        parts_: list[bytes] = []
        held = 0

        def close() -> pa.RecordBatch:
            ends = np.cumsum([len(b) // 4 for b in parts_])
            ids = np.frombuffer(b"".join(parts_), "<u4")
            path = f"{root}/shards/{part:06d}-{seq:05d}.bin"
            trial = f"{path}.{uuid.uuid4().hex}"
            with store.open_output_stream(trial) as f:
                f.write(pack(keys, ends, ids))
            store.move(trial, path)
            return batch({"part": [part], "seq": [seq], "path": [path], "n_docs": [len(keys)], "n_ids": [len(ids)]}, schema)

        for rows in batches:
            found = tok.encode(rows.column("text").to_pylist())
            for key, data in zip(rows.column("doc_id").to_pylist(), found, strict=True):
                keys.append(key)
                parts_.append(data + end)
                held += len(data) // 4 + 1
                if held >= SHARD_IDS:
                    yield close()
                    keys, parts_, held, seq = [], [], 0, seq + 1
        if keys:
            yield close()

    ordered.mapInArrow(run, "part int, seq int, path string, n_docs bigint, n_ids bigint").write.parquet(f"{folder}/list")
    return spark.read.parquet(f"{folder}/list")


def read_shards(shards: DataFrame, folder: str) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of every document, from the files alone.

    The running number of ids needs one row for each shard in one place; a shard
    holds ``SHARD_IDS`` ids, so that is a millionth of the corpus.
    """
    before = Window.orderBy("part", "seq").rowsBetween(Window.unboundedPreceding, -1)
    placed = shards.select("path", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).alias("first"))
    spread = placed.repartition(max(2, 2 * shards.sparkSession.sparkContext.defaultParallelism), "path")
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(folder)
        for rows in batches:
            for path, first in zip(rows.column("path").to_pylist(), rows.column("first").to_pylist(), strict=True):
                with store.open_input_file(path) as f:
                    keys, ends, ids = unpack(f.read())
                raw = memoryview(ids.astype("<u4").tobytes())
                starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)
                crcs = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
                yield batch({"doc_id": keys, "start": pa.array(starts + first), "n_tokens": pa.array(ends - starts), "ids_crc32": crcs}, schema)

    return spread.mapInArrow(run, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def encode_and_read(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Write all documents as shards in the shared folder and read them back."""
    folder = shared_dir(docs.sparkSession, "tokens")
    return read_shards(write_shards(docs, tokenizer, folder), folder)
