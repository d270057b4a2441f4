"""Row-wise kernels over Arrow batches: bounded output batches, columns that pass through untouched."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from typing import Any

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

FLUSH_BYTES = 8 << 20


def text_slices(texts: pa.Array, most: int = 64) -> Iterator[tuple[int, int]]:
    """Bounds of neighbouring rows, few enough and of about FLUSH_BYTES at most; a longer text stands alone."""
    sizes = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)
    at, n = 0, len(texts)
    while at < n:
        end, size = at, 0
        while end < n and end - at < most and (end == at or size + sizes[end] <= FLUSH_BYTES):
            size += int(sizes[end])
            end += 1
        yield at, end
        at = end


def map_texts(df: DataFrame, text: str, added: T.StructType, start: Callable[[], Callable[..., Iterable[tuple[tuple, int]]]], keep_text: bool = False, beside: str | None = None) -> DataFrame:
    """Add columns computed from the whole text of each row; null texts are handed on as empty ones.

    ``start`` runs once per task and gives a kernel from a list of texts to, for each, the values of the added
    columns and their size in bytes. Rows leave in batches of about FLUSH_BYTES, so one very long text or
    many large results never pile up. The text column itself is dropped unless ``keep_text``. A column named
    ``beside`` is dropped too, and its values are the kernel's second argument. A column of the input that bears
    the name of an added one is replaced.
    """
    through = [f for f in df.schema.fields if (keep_text or f.name != text) and f.name != beside and f.name not in added.names]
    schema = T.StructType([*through, *added.fields])
    names, arrow = [f.name for f in through], to_arrow_schema(schema)
    columns = df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = None
        for batch in batches:
            kernel = kernel or start()
            texts = batch.column(columns.index(text))
            rest = [batch.column(columns.index(n)) for n in names]
            for at, end in text_slices(texts):
                rows: list[tuple] = []
                size, first = 0, at
                more = [batch.column(columns.index(beside)).slice(at, end - at).to_pylist()] if beside else []
                for values, took in kernel([x or "" for x in texts.slice(at, end - at).to_pylist()], *more):
                    rows.append(values)
                    size += took
                    if size >= FLUSH_BYTES:
                        yield _batch(rows, rest, first, arrow, added)
                        first, rows, size = first + len(rows), [], 0
                if rows:
                    yield _batch(rows, rest, first, arrow, added)

    return df.mapInArrow(run, schema)


def _batch(rows: list[tuple], rest: list[pa.Array], first: int, arrow: pa.Schema, added: T.StructType) -> pa.RecordBatch:
    kept = [c.slice(first, len(rows)) for c in rest]
    fields = list(arrow)[len(kept) :]
    made: list[Any] = [pa.array([r[k] for r in rows], fields[k].type) for k in range(len(added))]
    return pa.RecordBatch.from_arrays([c if c.type == f.type else c.cast(f.type) for c, f in zip([*kept, *made], arrow, strict=True)], schema=arrow)
