"""Substring dedup: every word under a window of words that occurs elsewhere too is removed.

First pass: each partition sketches the windows it sees and the sketches are merged cell by cell. The
cell of a window comes from its minimizer, the least hash among the short word runs inside it, and a
minimizer counts once for each place where it stands. Two equal windows have the same minimizer at two
places, so a cell never counts less than any of its windows, while neighbouring windows share a place
and the sketch takes in a fourteenth of all windows only.

Second pass: windows whose cells all count two or more are grouped exactly, by 128-bit hashes. What
comes back to the documents are the few of them that occur once after all; everything else that the
sketch marked is repeated. The last pass removes the words under repeated windows.

A sketch of up to 2^MOST_BITS cells a row is broadcast as bits. Where so many cells would be crowded, the sketch is a table of
the cells that occur: they are counted by a shuffle, and each text gets those of its own cells that count
two or more, by joins. Both mark every repeated window, so results are the same.

Edge cases: null and empty texts and texts shorter than a window keep all words; very long texts are judged
whole, in slices that hold one of them at a time; repeated rows remove each other's windows, and no copy is
preferred, so there are no ties; an empty table gives no rows; other columns pass through, except that one
with the name of an added column is replaced.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow_rows import map_texts, text_slices
from .common import free_name, keep, read, whole_text
from .text_hash import hash_words, long_windows, windows

WINDOW, ANCHOR = 35, 8
#: Cells per row of the sketch: a power of two near a fifth of the text bytes, LEAST_BITS at least and MOST_BITS at most (2 x 64 MB
#: of bits are broadcast). Where that power is higher by more than CROWD_BITS (43 GB of text), about every cell has a minimizer and
#: the second pass would carry most windows: the sketch is a table of one row, finer by SPARE_BITS since only used cells take room.
LEAST_BITS, MOST_BITS, CROWD_BITS, SPARE_BITS, TABLE_BITS = 16, 29, 4, 8, 62
#: A cell with more than this part of all places is hot: there are fewer than HOT_CELLS of them, and they are broadcast.
HOT_CELLS = 10_000
ROWS, SHARDS = 2, 64
_SPREAD = [np.uint64(0xD6E8FEB86659FD93), np.uint64(0xA0761D6478BD642F)]
PART_VALUES = 2_000_000


def minimizers(words: np.ndarray, offsets: np.ndarray, window: int, anchor: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each window inside one text: its start, its minimizer's value, and whether its place is a new one."""
    runs = windows(words, anchor)
    span = window - anchor + 1
    n = len(words) - window + 1
    if n <= 0:
        return np.empty(0, np.int64), np.empty(0, np.uint64), np.empty(0, bool)
    value, place, width = runs, np.arange(len(runs)), 1
    while width < span:  # leftmost minimum over runs of growing width
        step = min(width, span - width)
        right = value[step:] < value[:-step]
        value, place = np.where(right, value[step:], value[:-step]), np.where(right, place[step:], place[:-step])
        width += step
    starts = np.arange(n)
    inside = starts + window <= np.repeat(offsets[1:], np.diff(offsets))[:n]
    starts, value, place = starts[inside], value[:n][inside], place[:n][inside]
    return starts, value, np.r_[True, place[1:] != place[:-1]][: len(place)]


def cells(values: np.ndarray, row: int, bits: int) -> np.ndarray:
    return ((values * _SPREAD[row]) >> np.uint64(64 - bits)).astype(np.int64)


def partial_sketch(values: np.ndarray, bits: int) -> Iterator[tuple[int, int, bytes]]:
    """(row, shard, packed cells) of one part: cells in order, with a mark on those met more than once."""
    for row in range(ROWS):
        cell, count = np.unique(cells(values, row, bits), return_counts=True)
        shard = cell >> (bits - 6)
        for s, a in zip(*np.unique(shard, return_index=True), strict=True):
            b = np.searchsorted(shard, s, side="right")
            code = (cell[a:b] - (int(s) << (bits - 6))) * 2 + (count[a:b] > 1)
            yield row, int(s), zlib.compress(np.diff(code, prepend=0).astype("<u4").tobytes(), 1)


def add_part(counts: np.ndarray, packed: bytes) -> None:
    """Counts saturate at two: nobody asks for more."""
    code = np.cumsum(np.frombuffer(zlib.decompress(packed), "<u4").astype(np.int64))
    counts[code >> 1] = np.minimum(counts[code >> 1] + 1 + (code & 1).astype(np.uint8), 2)


class Sketch:
    """The merged sketch, as a bit per cell: counted twice or more."""

    def __init__(self, bits: int):
        self.bits = bits
        self.marks = np.zeros((ROWS, (1 << bits) >> 3), np.uint8)

    def put(self, row: int, shard: int, marks: bytes) -> None:
        size = self.marks.shape[1] // SHARDS
        self.marks[row, shard * size : (shard + 1) * size] = np.frombuffer(marks, np.uint8)

    def repeated(self, values: np.ndarray, starts: np.ndarray, offsets: np.ndarray, own: list[list[int] | None]) -> np.ndarray:
        out = np.ones(len(values), bool)
        for row in range(ROWS):
            cell = cells(values[out], row, self.bits)
            out[out] = (self.marks[row][cell >> 3] >> (cell & 7).astype(np.uint8)) & 1 == 1
        return out


class CellTable:
    """A sketch that stays a table: ``own`` holds, for each text, those of its cells that count twice or more."""

    def __init__(self, bits: int):
        self.bits = bits

    def repeated(self, values: np.ndarray, starts: np.ndarray, offsets: np.ndarray, own: list[list[int] | None]) -> np.ndarray:
        out = np.zeros(len(values), bool)
        bounds = np.searchsorted(starts, offsets)
        for k, known in enumerate(own):
            if known:
                a, b = bounds[k : k + 2]
                out[a:b] = np.isin(cells(values[a:b], 0, self.bits), np.array(known, np.int64))
        return out


def text_cells(docs: DataFrame, bits: int, window: int, anchor: int) -> DataFrame:
    """(k, check, cell, n): the cells of each text of ``docs`` (text, k, check), with its minimizer places there, two at most."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, end in text_slices(batch.column(0)):
                part = batch.slice(at, end - at)
                (words,), offsets = hash_words(part.column(0).to_pylist())
                starts, value, new = minimizers(words, offsets, window, anchor)
                if not len(starts):
                    continue
                cell, text = cells(value[new], 0, bits), np.searchsorted(offsets, starts[new], side="right") - 1
                order = np.lexsort((cell, text))
                cell, text = cell[order], text[order]
                first = np.flatnonzero(np.r_[True, (cell[1:] != cell[:-1]) | (text[1:] != text[:-1])])
                n = np.minimum(np.diff(np.r_[first, len(cell)]), 2)
                columns = [part.column(1).to_numpy()[text[first]], part.column(2).to_numpy()[text[first]], cell[first], n]
                for a in range(0, len(first), 200_000):
                    yield pa.RecordBatch.from_arrays([pa.array(c[a : a + 200_000]) for c in columns], names=["k", "check", "cell", "n"])

    return docs.select("text", "k", "check").mapInArrow(run, "k long, check int, cell long, n long")


def repeated_cells(docs: DataFrame, bits: int, window: int = WINDOW, anchor: int = ANCHOR, hot_cells: int = HOT_CELLS) -> DataFrame:
    """(k, check, cells): the cells of each text that count twice or more over all rows, for a sketch too large to broadcast.

    Counts are combined before their shuffle. Hot cells, fewer than ``hot_cells`` by the size of their share, are broadcast,
    so no key of the join that follows holds more than that share of the places. Copies have one row.
    """
    places = keep(text_cells(docs, bits, window, anchor), "text_cells")
    counted = keep(places.groupBy("cell").agg(F.sum("n").alias("n")).filter("n > 1"), "repeated_cells")
    bound = (places.agg(F.sum("n")).first()[0] or 0) / hot_cells
    hot = F.broadcast(counted.filter(F.col("n") > bound).select("cell"))
    rare = counted.filter(F.col("n") <= bound).select("cell")
    found = places.join(hot, "cell", "left_semi").union(places.join(hot, "cell", "left_anti").join(rare, "cell", "left_semi"))
    return found.groupBy("k", "check").agg(F.collect_set("cell").alias("cells"))


def build_sketch(texts: DataFrame, bits: int, window: int = WINDOW, anchor: int = ANCHOR) -> Sketch:
    """Sketches of the partitions, merged shard by shard; only the final bits come to the driver."""

    def sketch(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        values, n = [], 0

        def flush() -> Iterator[pa.RecordBatch]:
            rows = list(partial_sketch(np.concatenate(values), bits))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int32(), pa.binary()), strict=True)], names=["row", "shard", "part"])

        for batch in batches:
            for at, end in text_slices(batch.column(0)):
                (words,), offsets = hash_words(batch.column(0).slice(at, end - at).to_pylist())
                _, value, new = minimizers(words, offsets, window, anchor)
                values.append(value[new])
                n += len(values[-1])
                if n >= PART_VALUES:
                    yield from flush()
                    values, n = [], 0
        if n:
            yield from flush()

    def merge(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, counts = None, None

        def out() -> pa.RecordBatch:
            marks = np.packbits(counts > 1, bitorder="little").tobytes()
            return pa.RecordBatch.from_arrays([pa.array([key[0]], pa.int32()), pa.array([key[1]], pa.int32()), pa.array([marks], pa.binary())], names=["row", "shard", "marks"])

        for batch in batches:
            for row, shard, part in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (row, shard) != key:
                    if key:
                        yield out()
                    key, counts = (row, shard), np.zeros((1 << bits) // SHARDS, np.uint8)
                add_part(counts, part)
        if key:
            yield out()

    parts = texts.select("text").mapInArrow(sketch, "row int, shard int, part binary")
    merged = parts.repartition("row", "shard").sortWithinPartitions("row", "shard").mapInArrow(merge, "row int, shard int, marks binary")
    made = Sketch(bits)
    for r in merged.toLocalIterator():
        made.put(r["row"], r["shard"], r["marks"])
    return made


def marked_windows(texts: list[str], own: list[list[int] | None], sketch: Sketch | CellTable, window: int, anchor: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Word hashes of both lanes, word offsets, and the starts of the windows that the sketch marks."""
    lanes, offsets = hash_words(texts, 2)
    starts, value, _ = minimizers(lanes[0], offsets, window, anchor)
    return lanes, offsets, starts[sketch.repeated(value, starts, offsets, own)]


def single_windows(docs: DataFrame, sketch, window: int = WINDOW, anchor: int = ANCHOR) -> DataFrame:
    """(k, check, starts): windows of a text that the sketch marks although they occur once."""

    def mark(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, end in text_slices(batch.column(0)):
                part = batch.slice(at, end - at)
                lanes, offsets, starts = marked_windows(part.column(0).to_pylist(), part.column(3).to_pylist(), sketch.value, window, anchor)
                if not len(starts):
                    continue
                text = np.searchsorted(offsets, starts, side="right") - 1
                # offsets of empty texts repeat; the last of equal offsets is the text that has the word
                k, check = part.column(1).to_numpy()[text], part.column(2).to_numpy()[text]
                place = (check.astype(np.int64) << 32) | (starts - offsets[text])
                columns = [long_windows(lanes[lane], window, lane)[starts].view(np.int64) for lane in (0, 1)]
                for a in range(0, len(starts), 200_000):
                    yield pa.RecordBatch.from_arrays([pa.array(c[a : a + 200_000]) for c in (*columns, k, place)], names=["h1", "h2", "k", "place"])

    marked = docs.select("text", "k", "check", "cells").mapInArrow(mark, "h1 long, h2 long, k long, place long")
    counted = marked.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.min("k").alias("k"), F.min("place").alias("place")).filter("n = 1")
    singles = counted.select("k", F.shiftright("place", 32).cast("int").alias("check"), F.expr("place & 4294967295").cast("int").alias("start"))
    return singles.groupBy("k", "check").agg(F.collect_list("start").alias("singles"))


KEPT = T.StructType([T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept", T.StringType())])


def sketch_bits(text_bytes: int) -> int:
    return max(LEAST_BITS, (max(1, text_bytes) // 5).bit_length())


def remove_repeats(df: DataFrame, text: str = "text", window: int = WINDOW, anchor: int = ANCHOR, bits: int | None = None, most_bits: int = MOST_BITS) -> DataFrame:
    """``df`` without its text, with ``n_words``, ``n_removed`` and ``kept``, the words left, joined by single spaces.

    A sketch of over 2^``most_bits`` cells a row is not broadcast: it is made smaller by up to CROWD_BITS, or else joined. The rows are the same.
    """
    spark = df.sparkSession
    docs = df.withColumn(text, whole_text(text))
    if bits is None:
        bits = sketch_bits(docs.agg(F.sum(F.octet_length(text))).first()[0] or 0)
    k, check, once, cell = (free_name(docs, n) for n in ("k", "check", "singles", "cells"))
    keyed = docs.withColumns({k: F.xxhash64(text), check: F.hash(text)})
    plain = [F.col(text).alias("text"), F.col(k).alias("k"), F.col(check).alias("check")]
    if bits <= most_bits + CROWD_BITS:
        made = build_sketch(docs.select(F.col(text).alias("text")), min(bits, most_bits), window, anchor)
        keyed = keyed.withColumn(cell, F.lit(None).cast("array<bigint>"))
    else:
        made = CellTable(min(TABLE_BITS, bits + SPARE_BITS))
        known = keep(repeated_cells(keyed.select(plain), made.bits, window, anchor), "cells_of_texts")
        known = known.select(F.col("k").alias(k), F.col("check").alias(check), F.col("cells").alias(cell))
        keyed = keep(keyed.join(known, [k, check], "left"), "texts_with_cells")
    sketch = spark.sparkContext.broadcast(made)
    singles = keep(single_windows(keyed.select(*plain, F.col(cell).alias("cells")), sketch, window, anchor), "singles")
    singles = singles.select(F.col("k").alias(k), F.col("check").alias(check), F.col("singles").alias(once))
    joined = keyed.join(singles, [k, check], "left").withColumn(once, F.struct(F.col(once).alias("singles"), F.col(cell).alias("cells"))).drop(k, check, cell)

    def start() -> Callable[..., Iterable[tuple[tuple, int]]]:
        def kernel(texts: list[str], beside: list[dict]) -> Iterator[tuple[tuple, int]]:
            _, offsets, starts = marked_windows(texts, [b["cells"] for b in beside], sketch.value, window, anchor)
            for k, (x, single) in enumerate(zip(texts, (b["singles"] for b in beside), strict=True)):
                words = x.encode("utf-8", "surrogatepass").split()
                a, b = np.searchsorted(starts, offsets[k : k + 2])
                own = starts[a:b] - offsets[k]
                if single:
                    own = np.setdiff1d(own, np.array(single, np.int64))
                if len(own):
                    step = np.zeros(len(words) + 1, np.int64)
                    np.add.at(step, own, 1)
                    np.add.at(step, own + window, -1)
                    left = np.cumsum(step)[:-1] == 0
                    kept = b" ".join([words[i] for i in np.flatnonzero(left)])
                    removed = len(words) - int(left.sum())
                else:
                    kept, removed = b" ".join(words), 0
                yield (len(words), removed, kept.decode("utf-8", "surrogatepass")), len(kept)

        return kernel

    return map_texts(joined, text, KEPT, start, beside=once)


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


OP9_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS rid, doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents
), g AS (
  SELECT rid, unnest(generate_series(1, len(ws) - 34)) AS p, ws FROM d WHERE len(ws) >= 35
), h AS (
  SELECT rid, p, md5(array_to_string(list_slice(ws, p, p + 34), ' ')) AS s FROM g
), c AS (
  SELECT rid, p, count(*) OVER (PARTITION BY s) AS n FROM h
), q AS (
  SELECT rid, p, max(CASE WHEN n > 1 THEN p END) OVER (PARTITION BY rid ORDER BY p) AS last_p FROM c
), w AS (
  SELECT rid, doc_id, unnest(generate_series(1, len(ws))) AS p, unnest(ws) AS word FROM d WHERE len(ws) > 0
), m AS (
  SELECT w.rid, w.p, w.word, max(q.last_p) OVER (PARTITION BY w.rid ORDER BY w.p) AS last_p FROM w LEFT JOIN q ON q.rid = w.rid AND q.p = w.p
), k AS (
  SELECT rid, count(*) AS n_words, count(*) FILTER (WHERE last_p > p - 35) AS n_removed,
         coalesce(string_agg(word, ' ' ORDER BY p) FILTER (WHERE last_p IS NULL OR last_p <= p - 35), '') AS kept
  FROM m GROUP BY rid
)
SELECT d.doc_id, CAST(coalesce(k.n_words, 0) AS BIGINT) AS n_words, CAST(coalesce(k.n_removed, 0) AS BIGINT) AS n_removed, sha256(coalesce(k.kept, '')) AS kept_sha256
FROM d LEFT JOIN k USING (rid)
"""
