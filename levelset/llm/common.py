"""Helpers shared by the training-data operators.

Everything here is about moving whole texts between Spark and Python in bounded
pieces: no helper drops, cuts or samples rows.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from levelset.checkpoints import cut, shared_checkpoints  # noqa: F401

#: Code points of text that one Python step holds at a time (a single longer text is a step of its own).
STEP_CHARS = 1_500_000

#: The white space of the word contracts: blank and \\t..\\r, which is what ``bytes.split()`` cuts at.
SPACES = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read by Spark (any file system that Spark knows)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_steps(batch: pa.RecordBatch, column: str = "text", limit: int = STEP_CHARS) -> Iterator[pa.RecordBatch]:
    """Slices of ``batch`` with about ``limit`` bytes of ``column`` each, in order and without loss."""
    n = batch.num_rows
    if n == 0:
        return
    col = batch.column(batch.schema.get_field_index(column))
    sizes = np.asarray(pc.fill_null(pc.binary_length(col), 0)).astype(np.int64)
    ends = np.cumsum(sizes)
    start = 0
    while start < n:
        base = ends[start - 1] if start else 0
        stop = int(np.searchsorted(ends, base + limit, side="right"))
        stop = max(stop, start + 1)
        yield batch.slice(start, stop - start)
        start = stop


def per_text(df: DataFrame, work: Callable[[list, list], dict], schema: str, key: str = "doc_id", text: str = "text", limit: int = STEP_CHARS) -> DataFrame:
    """Rows of ``work(keys, texts)`` for each bounded step of ``df``; null texts arrive as ``""``.

    ``work`` gets two lists and gives columns (lists or arrays) named as in ``schema``.
    """
    from pyspark.sql.types import StructType

    fields = StructType.fromDDL(schema)
    from pyspark.sql.pandas.types import to_arrow_schema

    arrow = to_arrow_schema(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for step in text_steps(batch, "_text", limit):
                keys, texts = step.column(0).to_pylist(), step.column(1).to_pylist()
                out = work(keys, [t or "" for t in texts])
                yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in arrow], schema=arrow)

    return df.select(F.col(key).alias("_key"), F.col(text).cast("string").alias("_text")).mapInArrow(run, fields)


def append_text(df: DataFrame, work: Callable[[list], list], name: str, kind: str, text: str = "text", limit: int = STEP_CHARS) -> DataFrame:
    """``df`` with one more column: ``work(texts)`` for each bounded step; rows stay where they are."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    fields = StructType([*df.schema.fields, *StructType.fromDDL(f"`{name}` {kind}").fields])
    arrow = to_arrow_schema(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for step in text_steps(batch, text, limit):
                texts = step.column(step.schema.get_field_index(text)).to_pylist()
                new = pa.array(work([t or "" for t in texts]), type=arrow.field(len(arrow) - 1).type)
                yield pa.RecordBatch.from_arrays([c if c.type == f.type else c.cast(f.type) for c, f in zip([*step.columns, new], arrow)], schema=arrow)

    return df.mapInArrow(run, fields)


def unused(df: DataFrame, name: str) -> str:
    """A column name that ``df`` does not have, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def ascii_lower(col):
    """A-Z to a-z and nothing else (``lower`` would also fold other scripts)."""
    return F.translate(col, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


#: For ``str.translate``: A-Z to a-z and nothing else.
LOWER_AZ = {c: c + 32 for c in range(65, 91)}


def give_back() -> None:
    """Hand freed memory back to the system, which the C library would keep: a driver lives on for long stages after it has fitted a model."""
    gc.collect()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def memo(fn):
    """Remember results by arguments within the process (models are trained once)."""
    kept: dict = {}

    def call(*args):
        if args not in kept:
            kept[args] = fn(*args)
        return kept[args]

    call.__doc__, call.__name__ = fn.__doc__, fn.__name__
    return call
