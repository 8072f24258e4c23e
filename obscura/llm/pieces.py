"""SentencePiece encoding and decoding by vectorised merge rounds.

A text becomes units that no piece of the vocabulary crosses: a piece has its word
mark only in front, and no longer piece holds a line feed. Units not yet known are
laid out as one flat numpy array of symbols. Each round finds, for every unit at
once, the least rank among its neighbouring pairs, merges that pair where it stands
leftmost, and closes the gaps, until no unit has a pair left. If no merge of the new
symbol can outrank the pair itself, all its places in the unit merge in one round.
Characters outside the vocabulary become byte pieces.

Defined results: a null or empty text has the end id alone and decodes to an empty
text; repeated rows are encoded one by one; an empty table gives an empty result;
only ``doc_id`` and ``text`` are looked at.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from obscura.llm.common import batch, text_or_empty

MARK = "▁"
#: Units that a worker remembers before it starts anew.
CACHE = 400_000
#: Symbols laid out at a time; bounds the arrays of one call.
LAYOUT = 2_000_000
_NONE = np.int64(1 << 60)
_MODELS: dict[str, Pieces] = {}


class Pieces:
    """A BPE model file of the sentencepiece library, for whole batches of units."""

    def __init__(self, path: str) -> None:
        from sentencepiece import sentencepiece_model_pb2 as proto

        model = proto.ModelProto()
        with open(path, "rb") as f:
            model.ParseFromString(f.read())
        spec = model.normalizer_spec
        if model.trainer_spec.model_type != 2 or spec.precompiled_charsmap or spec.remove_extra_whitespaces or not spec.add_dummy_prefix:
            raise ValueError("only BPE models with the identity normaliser and a dummy prefix are supported")
        self.eos = next(i for i, p in enumerate(model.pieces) if p.piece == "</s>")
        self.unk = next(i for i, p in enumerate(model.pieces) if p.type == 2)
        normal = {p.piece: (i, p.score) for i, p in enumerate(model.pieces) if p.type in (1, 4, 5)}
        bytes_ = {p.piece: i for i, p in enumerate(model.pieces) if p.type == 6}
        self.byte_ids = [bytes_.get(f"<0x{b:02X}>") for b in range(256)] if model.trainer_spec.byte_fallback else None
        self.surface = [p.piece.replace(MARK, " ").encode() if p.type in (1, 4, 5) else b"" for p in model.pieces]
        for b in range(256):
            if self.byte_ids:
                self.surface[self.byte_ids[b]] = bytes([b])
        self.split_marks = not any(MARK in p.lstrip(MARK) for p in normal)
        self.split_feeds = not any("\n" in p and len(p) > 1 for p in normal)
        # symbols: the normal pieces, then characters that only stand inside pieces
        self.symbol = {p: k for k, p in enumerate(normal)}
        for p in list(normal):
            for c in p:
                self.symbol.setdefault(c, len(self.symbol))
        self.piece_id = np.array([normal[p][0] if p in normal else -1 for p in self.symbol], np.int64)
        self.size = len(self.symbol) + 1  # the last stands for a character that is in no piece
        order = {p: r for r, p in enumerate(sorted(normal, key=lambda p: (-normal[p][1], normal[p][0])))}
        ties = {}
        for p, (_, s) in normal.items():
            ties.setdefault(s, []).append(p)
        for group in ties.values():  # equal scores rank equally: the leftmost pair wins
            for p in group:
                order[p] = order[group[0]]
        pairs = []
        for p in normal:
            for k in range(1, len(p)):
                if p[:k] in self.symbol and p[k:] in self.symbol:
                    pairs.append((self.symbol[p[:k]] * self.size + self.symbol[p[k:]], order[p], self.symbol[p]))
        table = np.array(sorted(pairs), np.int64).reshape(-1, 3)
        self.keys, self.ranks, self.merged = table[:, 0].copy(), table[:, 1].copy(), table[:, 2].copy()
        best = np.full(self.size, _NONE)  # least rank of a merge in which a symbol takes part
        np.minimum.at(best, self.keys // self.size, self.ranks)
        np.minimum.at(best, self.keys % self.size, self.ranks)
        own = np.full(self.size, -1, np.int64)
        own[self.merged] = self.ranks
        self.calm = best > own
        self.head: dict[str, tuple[bytes, bytes]] = {}
        self.marked: dict[str, tuple[bytes, bytes]] = {}

    def _look(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank and merged symbol of each pair; rank ``_NONE`` where there is no merge."""
        key = left * self.size + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        hit = self.keys[at] == key
        return np.where(hit, self.ranks[at], _NONE), np.where(hit, self.merged[at], -1)

    def merge(self, units: list[str]) -> list[list[int]]:
        """Ids of each unit."""
        out: list[list[int]] = []
        at = 0
        while at < len(units):
            end, held = at, 0
            while end < len(units) and (end == at or held + len(units[end]) <= LAYOUT):
                held += len(units[end])
                end += 1
            out += self._merge(units[at:end])
            at = end
        return out

    def _merge(self, units: list[str]) -> list[list[int]]:
        text = "".join(units)
        lengths = np.array([len(u) for u in units], np.int64)
        other = self.size - 1
        codes = np.frombuffer(text.encode("utf-32-le"), "<u4")
        kinds, where = np.unique(codes, return_inverse=True)
        known = np.array([self.symbol.get(chr(c), other) for c in kinds], np.int64)
        sym = known[where]
        unit = np.repeat(np.arange(len(units)), lengths)
        spot = np.arange(len(sym))
        done: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        rank = np.full(len(sym), _NONE)
        into = np.full(len(sym), -1, np.int64)
        if len(sym) > 1:
            rank[:-1], into[:-1] = self._look(sym[:-1], sym[1:])
            last = np.flatnonzero(unit[1:] != unit[:-1])
            rank[last] = _NONE
        while len(sym):
            starts = np.flatnonzero(np.concatenate([[True], unit[1:] != unit[:-1]]))
            sizes = np.diff(np.append(starts, len(sym)))
            least = np.minimum.reduceat(rank, starts)
            over = least == _NONE
            if over.any():  # units without a pair are finished and leave the layout
                gone = np.repeat(over, sizes)
                done.append((sym[gone], unit[gone], spot[gone]))
                stay = ~gone
                sym, unit, spot, rank, into = sym[stay], unit[stay], spot[stay], rank[stay], into[stay]
                starts = np.flatnonzero(np.concatenate([[True], unit[1:] != unit[:-1]])) if len(sym) else starts[:0]
                sizes, least = np.diff(np.append(starts, len(sym))), least[~over]
                if not len(sym):
                    break
            hits = np.flatnonzero(rank == np.repeat(least, sizes))
            first = np.concatenate([[True], unit[hits[1:]] != unit[hits[:-1]]])
            lead = hits[first][np.cumsum(first) - 1]  # the leftmost hit of each hit's unit
            same = (sym[hits] == sym[lead]) & (sym[hits + 1] == sym[lead + 1]) & self.calm[into[hits]]
            use = first | same
            # of neighbours that share a symbol (a a a) every second one merges, counted from the left
            hits = hits[use]
            chained = np.concatenate([[False], hits[1:] == hits[:-1] + 1])
            anchor = np.maximum.accumulate(np.where(chained, 0, np.arange(len(hits))))
            hits = hits[(np.arange(len(hits)) - anchor) % 2 == 0]
            sym[hits] = into[hits]
            keep = np.ones(len(sym), bool)
            keep[hits + 1] = False
            moved = np.cumsum(keep) - 1
            sym, unit, spot, rank, into = sym[keep], unit[keep], spot[keep], rank[keep], into[keep]
            new = moved[hits]
            touch = np.unique(np.concatenate([new, new - 1]))
            touch = touch[touch >= 0]
            rank[touch], into[touch] = _NONE, -1
            inside = touch[touch < len(sym) - 1]
            inside = inside[unit[inside] == unit[inside + 1]]
            rank[inside], into[inside] = self._look(sym[inside], sym[inside + 1])
        if not done:
            return [[] for _ in units]
        sym, unit, spot = (np.concatenate(x) for x in zip(*done, strict=True))
        order = np.argsort(spot, kind="stable")
        sym, unit, spot = sym[order], unit[order], spot[order]
        ids = np.where(sym == other, -1, self.piece_id[np.minimum(sym, other - 1)])
        bounds = np.searchsorted(unit, np.arange(len(units) + 1))
        plain = ids.tolist()
        odd = np.flatnonzero(ids < 0)
        if not len(odd):
            return [plain[a:b] for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]
        out = []
        for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
            row: list[int] = []
            for k in range(a, b):
                if plain[k] >= 0:
                    row.append(plain[k])
                elif self.byte_ids:
                    row += [self.byte_ids[x] for x in text[int(spot[k])].encode()]
                else:
                    row.append(self.unk)
            out.append(row)
        return out

    def _cut(self, text: str) -> list[list[str]] | None:
        """Lines of parts, of which all but each line's first begin with the mark; None for odd texts."""
        if not (self.split_marks and self.split_feeds) or text[:1] == " " or "  " in text or MARK in text:
            return None
        return [line.split(" ") for line in text.split("\n")]

    def _learn(self, known: dict[str, tuple[bytes, bytes]], units: set[str], lead: str) -> None:
        new = [u for u in units if u not in known]
        for u, ids in zip(new, self.merge([lead + u for u in new]), strict=True):
            known[u] = (b" ".join(b"%d" % i for i in ids), b"".join(map(self.surface.__getitem__, ids)))

    def encode(self, texts: list[str]) -> list[tuple[bytes, bytes]]:
        """Of each text: the decimal ids with the end id, and what they decode to."""
        if len(self.head) + len(self.marked) > CACHE:
            self.head.clear()
            self.marked.clear()
        cut, heads, tails = [], {"\n"}, set()
        for text in texts:
            lines = self._cut(text)
            if lines is None:
                full = MARK + text.replace(" ", MARK)
                lines = re.findall(f"{MARK}+[^{MARK}]*|[^{MARK}]+", full) if self.split_marks else [full]
                heads.update(lines)
            else:
                tails.add(lines[0][0])
                for k, parts in enumerate(lines):
                    if k and parts[0]:
                        heads.add(parts[0])
                    tails.update(parts[1:])
            cut.append(lines)
        self._learn(self.head, heads, "")
        self._learn(self.marked, tails, MARK)
        head, marked, feed = self.head, self.marked.__getitem__, self.head["\n"]
        end, out = b"%d" % self.eos, []
        for text, lines in zip(texts, cut, strict=True):
            if not text:
                out.append((end, b""))
                continue
            if isinstance(lines[0], str):
                found = [head[u] for u in lines]
            else:
                found = []
                for k, parts in enumerate(lines):
                    if k:
                        found.append(feed)
                        if parts[0]:
                            found.append(head[parts[0]])
                    else:
                        found.append(marked(parts[0]))
                    found += map(marked, parts[1:])
            ids, surface = zip(*found, strict=True)
            whole = b"".join(surface)
            out.append((b" ".join([*ids, end]), whole[1:] if whole[:1] == b" " else whole))
        return out


def model(path: str) -> Pieces:
    """One model for each worker process and file."""
    if path not in _MODELS:
        _MODELS[path] = Pieces(path)
    return _MODELS[path]


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, ids (decimal, joined by a space) and decoded text of every document."""
    schema = pa.schema([("doc_id", pa.int64()), ("ids", pa.string()), ("decoded", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            found = model(path).encode(rows.column("text").to_pylist())
            yield batch({"doc_id": rows.column("doc_id"), "ids": [i.decode() for i, _ in found], "decoded": [d.decode(errors="replace") for _, d in found]}, schema)

    return docs.select(docs["doc_id"].cast("bigint").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(run, "doc_id bigint, ids string, decoded string")


def digests(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of every document."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in batches:
            found = model(path).encode(rows.column("text").to_pylist())
            yield batch(
                {
                    "doc_id": rows.column("doc_id"),
                    "n_tokens": [i.count(b" ") + 1 for i, _ in found],
                    "ids_sha256": [hashlib.sha256(i).hexdigest() for i, _ in found],
                    "decoded_sha256": [hashlib.sha256(d).hexdigest() for _, d in found],
                },
                schema,
            )

    return docs.select(docs["doc_id"].cast("bigint").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(
        run, "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string"
    )
