"""Texts as units, tokens and sensitive terms, and their printing after generalisation."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from obscura.operators import lexicon
from obscura.sources.sinks import settled

UNITS = {"sentence": r"[.\n]+", "paragraph": r"\n+"}
#: Words that are common enough to be no content.
STOP_WORDS = 200
PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}",
    "phone": r"\+\d[\d -]{7,14}\d",
    "ip": r"\b\d{1,3}\.\d{1,3}\.\d{1,3}\.\d{1,3}\b",
    "token": r"\b[A-Z]{4}[A-Z0-9]{12,}\b",
}
#: The same for Java, whose word ends lie at letters of any script; here, as in the twins, at those of ASCII.
JAVA_PATTERNS = {k: p.replace(r"\b", r"(?:(?<=\w)(?!\w)|(?<!\w)(?=\w))") for k, p in PATTERNS.items()}


def segments(docs: DataFrame, unit: str = "sentence") -> DataFrame:
    """(doc_id, lang, seg_no, segment) of the units that are not blank."""
    cut = docs.select("doc_id", "lang", F.posexplode(F.split("text", UNITS[unit], -1)).alias("seg_no", "segment"))
    return cut.where(F.trim("segment") != "")


def tokens(seg: DataFrame) -> DataFrame:
    """(doc_id, seg_no, pos, word)."""
    return seg.select("doc_id", "seg_no", F.posexplode(lexicon.words_of(F.col("segment"))).alias("pos", "word"))


def content_terms(tok: DataFrame, voc: DataFrame, stop: int = STOP_WORDS) -> DataFrame:
    """(doc_id, seg_no, word, pos): distinct words of a unit that are not common, with their first place."""
    common = F.broadcast(lexicon.frequent(voc, stop))  # ``stop`` rows
    return tok.join(common, "word", "left_anti").groupBy("doc_id", "seg_no", "word").agg(F.min("pos").alias("pos"))


def problems(terms: DataFrame, paths: DataFrame) -> DataFrame:
    """(doc_id, seg_no, m, terms, nodes, vols, ents): one row a unit, terms by first place.

    Names, volumes and entropies are collected apart, so that what a query does not
    use does not travel; nodes are functions of word and language.
    """
    joined = terms.join(paths, "word")
    gather = lambda *c: F.sort_array(F.collect_list(F.struct("pos", *c)))
    rows = joined.groupBy("doc_id", "seg_no").agg(gather("word", "lang").alias("x"), gather("volume").alias("v"), gather("entropy").alias("e"))
    return rows.select(
        "doc_id",
        "seg_no",
        F.size("v").alias("m"),
        F.transform("x", lambda t: t["word"]).alias("terms"),
        F.transform("x", lambda t: F.concat(F.array(t["word"]), lexicon.levels(t["word"], t["lang"]))).alias("nodes"),
        F.transform("v", lambda t: t["volume"]).alias("vols"),
        F.transform("e", lambda t: t["entropy"]).alias("ents"),
    )


#: Bytes of the words of a chunk: units that look up their words together.
CHUNK = 1 << 25
#: Bytes of a word's number.
WIDTH = 3
#: Bytes of numbers in a batch of problems; rows of a batch of words.
BATCH, ROWS = WIDTH << 16, 1 << 16
_CODED = {"chunk": "bigint", "word": "string", "lang": "string", "n": "bigint", "id": "int", "own": "boolean", "doc_id": "bigint", "seg_no": "int", "ids": "binary"}


def _slices(batches: Iterator[pa.RecordBatch], column: str, most: int) -> Iterator[pa.Table]:
    """Rows together that hold ``most`` bytes in ``column``, of one row at least."""
    held, n = [], 0
    for rows in batches:
        upto = np.cumsum(pc.binary_length(rows.column(column)).fill_null(0).to_numpy().astype(np.int64))
        low = done = 0
        while low < rows.num_rows:
            high = int(np.searchsorted(upto, done + most - n, "right"))
            if high == low and not held:
                high += 1
            if high > low:
                held.append(rows.slice(low, high - low))
            n += int(upto[high - 1]) - done if high else 0
            low, done = high, int(upto[high - 1]) if high else 0
            if low < rows.num_rows:
                yield pa.Table.from_batches(held)
                held, n = [], 0
    if held:
        yield pa.Table.from_batches(held)


def _numbers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of ``WIDTH`` bytes, and how many each row has."""
    many = pc.binary_length(column).to_numpy().astype(np.int64) // WIDTH
    begin = int(np.frombuffer(column.buffers()[1], np.int32)[column.offset]) if len(column) else 0
    wide = np.zeros((int(many.sum()), 4), np.uint8)
    if len(wide):
        wide[:, :WIDTH] = np.frombuffer(column.buffers()[2], np.uint8)[begin : begin + len(wide) * WIDTH].reshape(-1, WIDTH)
    return wide.view("<i4")[:, 0], many


def _first_places(keys: np.ndarray) -> np.ndarray:
    """Places, ascending, at which a key comes for the first time."""
    n = max(1, len(keys))
    if len(keys) and int(keys.max()) < (1 << 62) // n:  # key and place in one number sort faster
        both = np.sort(keys * n + np.arange(n))
        key = both // n
        return np.sort(both[np.r_[True, key[1:] != key[:-1]]] % n)
    return np.sort(np.unique(keys, return_index=True)[1])


def _code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Chunks of units (part, doc_id, lang, seg_no, words): their words by language with counts, and units as numbers of their distinct words."""
    for k, rows in enumerate(_slices(batches, "words", CHUNK)):
        rows = rows.combine_chunks()
        column = lambda c: rows.column(c).chunk(0)  # noqa: B023, E731
        chunk = (rows.column("part")[0].as_py() << 32) + k
        lists = pc.split_pattern(column("words"), " ")
        each = lists.value_lengths().fill_null(0).to_numpy().astype(np.int64)
        coded = lists.flatten().dictionary_encode()
        if len(coded.dictionary) >> 8 * WIDTH:
            raise ValueError("a unit has too many distinct words")
        words, codes = coded.dictionary, coded.indices.to_numpy().astype(np.int64)
        tongue = column("lang").dictionary_encode(null_encoding="encode")
        of = tongue.indices.to_numpy().astype(np.int64)
        many = len(tongue.dictionary)
        unit = np.repeat(np.arange(len(each)), each)
        pair, n = np.unique(codes * many + of[unit], return_counts=True)
        word = pair // many
        own = np.r_[True, word[1:] != word[:-1]][: len(word)]
        place = _first_places(unit * max(1, len(words)) + codes)  # distinct words of a unit by their first place
        ends = np.r_[0, np.cumsum(np.bincount(unit[place], minlength=len(each)))].astype(np.int32) * WIDTH
        ids = np.ascontiguousarray(codes[place].astype("<i4").view(np.uint8).reshape(-1, 4)[:, :WIDTH])
        ids = pa.Array.from_buffers(pa.binary(), len(each), [None, pa.py_buffer(ends), pa.py_buffer(ids)])
        one = {"word": words.take(pa.array(word)), "lang": tongue.dictionary.take(pa.array(pair % many)), "n": pa.array(n, pa.int64()), "id": pa.array(word, pa.int32()), "own": pa.array(own)}
        two = {"doc_id": column("doc_id"), "seg_no": column("seg_no"), "ids": ids}
        kinds = {"chunk": pa.int64(), "word": pa.string(), "lang": pa.string(), "n": pa.int64(), "id": pa.int32(), "own": pa.bool_(), "doc_id": pa.int64(), "seg_no": pa.int32(), "ids": pa.binary()}
        for part in (one, two):
            size = len(next(iter(part.values())))
            every = {"chunk": pa.array(np.full(size, chunk)), **part}
            out = pa.RecordBatch.from_arrays([every[c].cast(t) if c in every else pa.nulls(size, t) for c, t in kinds.items()], names=list(kinds))
            for low in range(0, size, ROWS):
                yield out.slice(low, ROWS)


def coded(docs: DataFrame, unit: str) -> tuple[DataFrame, DataFrame]:
    """Words (chunk, id, word, lang, n, own) and units (chunk, doc_id, seg_no, ids) of a corpus, read and cut once.

    A chunk is a run of units of one task. It holds each of its words once, for each language, by a number; ``own``
    marks one row of each word. A unit names its distinct words by these numbers, by first place, so that words are
    looked up once a chunk and not once an occurrence. Both are in one table in the shared folder. What goes to
    Python holds no lists: Spark measures a batch of lists again for each row.
    """
    low = docs.select("doc_id", "lang", F.lower("text").alias("text"))  # words of units are then those of the text
    seg = segments(low, unit).select(F.spark_partition_id().alias("part"), "doc_id", "lang", "seg_no", F.nullif(F.array_join(lexicon.words_of(F.col("segment")), " "), F.lit("")).alias("words"))
    both = settled(seg.mapInArrow(_code, ", ".join(f"{c} {t}" for c, t in _CODED.items())), "coded")
    return both.where("id is not null").select("chunk", "id", "word", "lang", "n", "own"), both.where("ids is not null").select("chunk", "doc_id", "seg_no", "ids")


#: What a problem may hold besides its key, m and volumes.
PARTS = ("terms", "nodes", "ents")


def looked_up(words: DataFrame, units: DataFrame, paths: DataFrame, parts: tuple[str, ...] = PARTS, packed: bool = False) -> DataFrame:
    """(doc_id, seg_no, m, vols) and ``parts``: units of ``coded`` with the paths of those of their words that have one.

    Paths travel to the chunk of their word, ahead of its units; one task at a time holds those of a chunk.
    With ``packed``, volumes and entropies are bytes, as ``search.solve`` takes them.
    """
    from obscura.operators import search

    kinds = {"volume": pa.int64(), "entropy": pa.float64()}
    need = {"volume": "array<bigint>"} | ({"entropy": "array<double>"} if "ents" in parts else {}) | ({"word": "string"} if {"terms", "nodes"} & {*parts} else {}) | ({"path_lang": "string"} if "nodes" in parts else {})
    known = words.where("own").select("chunk", "id", "word").join(paths.withColumnRenamed("lang", "path_lang"), "word").select("chunk", "id", *(F.array_join(F.col(c).cast("array<string>"), " ").alias(c) if c in kinds else c for c in need))
    every = known.unionByName(units, allowMissingColumns=True).withColumn("unit", F.col("id").isNull())
    names = {"volume": "vols", "entropy": "ents", "word": "terms", "path_lang": "langs"}

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, place = None, [], None
        for rows in batches:
            chunk, is_unit = rows.column("chunk").to_numpy(), rows.column("unit").to_numpy(zero_copy_only=False)
            cuts = np.flatnonzero((chunk[1:] != chunk[:-1]) | (is_unit[1:] != is_unit[:-1])) + 1
            for low, high in zip([0, *cuts.tolist()], [*cuts.tolist(), rows.num_rows], strict=True):
                if low == high:
                    continue
                run = rows.slice(low, high - low)
                if chunk[low] != at:
                    at, held, place = chunk[low], [], None
                if not is_unit[low]:
                    held.append(run.select(["id", *need]))
                    continue
                if place is None:
                    if not held:
                        continue
                    table = pa.Table.from_batches(held).combine_chunks()
                    ids = table.column("id").to_numpy()
                    place = np.full(int(ids.max()) + 1, -1)
                    place[ids] = np.arange(len(ids))
                    columns = {c: table.column(c).chunk(0) for c in need}
                    for c in kinds.keys() & need.keys():
                        lists = pc.split_pattern(columns[c], " ")
                        columns[c] = pa.ListArray.from_arrays(lists.offsets, lists.values.cast(kinds[c]))
                    flat = {c: (columns[c].flatten().to_numpy(), columns[c].value_lengths().to_numpy().astype(np.int64)) for c in need if packed and c in ("volume", "entropy")}
                for some in _slices(iter([run]), "ids", BATCH):
                    some = some.combine_chunks()
                    code, each = _numbers(some.column("ids").chunk(0))
                    unit = np.repeat(np.arange(len(each)), each)
                    item = np.where(code < len(place), place[np.minimum(code, len(place) - 1)], -1)
                    hit = item >= 0
                    m = np.bincount(unit[hit], minlength=len(each))
                    mine = np.flatnonzero(m)
                    ends, item = pa.array(np.r_[0, np.cumsum(m[mine])], pa.int32()), item[hit]
                    keys = [some.column(c).chunk(0).take(pa.array(mine)) for c in ("doc_id", "seg_no")]

                    def listed(c):
                        if c not in flat:
                            return pa.ListArray.from_arrays(ends, columns[c].take(pa.array(item)))  # noqa: B023
                        values, sizes = flat[c]  # noqa: B023
                        begin = np.cumsum(sizes) - sizes
                        return search.packed(values[search._runs(begin[item], sizes[item])], sizes[item], m[mine])  # noqa: B023

                    yield pa.RecordBatch.from_arrays([*keys, pa.array(m[mine], pa.int32()), *(listed(c) for c in need)], names=["doc_id", "seg_no", "m", *(names[c] for c in need)])

    dealt = every.repartition("chunk").sortWithinPartitions("chunk", "unit")
    rows = dealt.mapInArrow(join, "doc_id bigint, seg_no int, m int, " + ", ".join(f"{names[c]} " + ("binary" if packed and c in ("volume", "entropy") else f"array<{t}>") for c, t in need.items()))
    if "nodes" in parts:  # functions of word and language
        rows = rows.withColumn("nodes", F.zip_with("terms", "langs", lambda w, l: F.concat(F.array(w), lexicon.levels(w, l))))
    return rows.select("doc_id", "seg_no", "m", *(c for c in ("terms", "nodes") if c in parts), "vols", *(["ents"] if "ents" in parts else []))


def lexical_problems(docs: DataFrame, unit: str = "sentence", most: int | None = None, parts: tuple[str, ...] = PARTS, packed: bool = False) -> DataFrame:
    """Problems of all units of a corpus over its own lexical tree; with at most ``most`` terms, if given.

    One row a unit, terms by first place; of ``parts`` only what a query uses should travel. The words, the
    vocabulary and the first senses are written once to the shared folder.
    """
    words, units = coded(docs, unit)
    voc = settled(lexicon.counted(words), "vocabulary")
    common = F.broadcast(lexicon.frequent(voc, STOP_WORDS))  # ``STOP_WORDS`` rows
    paths = lexicon.volume_paths(settled(lexicon.first_sense(voc), "senses")).join(common, "word", "left_anti")
    every = looked_up(words, units, paths, parts, packed)
    return every if most is None else every.where(F.col("m") <= most)


def chosen_nodes(levels: Column, nodes: Column) -> Column:
    return F.zip_with(levels, nodes, lambda l, n: F.get(n, l))


def render(segment: Column, terms: Column, chosen: Column) -> Column:
    """A unit with each sensitive term replaced by its chosen node; case, marks and spaces of the rest stay.

    Where lower case has another number of characters than the text, words cannot be
    told by their place, and the lower-cased text is printed.
    """
    low = F.lower(segment)
    base = F.when(F.length(low) == F.length(segment), segment).otherwise(low)
    swap = F.map_from_arrays(terms, chosen)
    pieces = F.regexp_extract_all(base, F.lit(rf"{lexicon.WORD}|\P{{L}}+"), F.lit(0))
    return F.array_join(F.transform(pieces, lambda w: F.coalesce(F.element_at(swap, F.lower(w)), w)), "")
