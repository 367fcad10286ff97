"""Vertex ids as columns: owners, local parts, strands, packed destinations, bitmap words."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

HEAVY_SHIFT = 40


def local_bits_for(max_id: int, m: int) -> int:
    """Bits of the local part when ids up to ``max_id`` are dealt to ``m`` owners by their high bits."""
    return max(1, math.ceil(math.log2(max(2, math.ceil((max_id + 1) / m)))))


def owner(v: Column, m: int, scheme: str = "block", local_bits: int | None = None) -> Column:
    """The owner of a vertex: its high bits (block), its remainder (cyclic) or a hash."""
    if scheme == "block":
        return F.shiftright(v, local_bits).cast("int")
    if scheme == "cyclic":
        return F.pmod(v, F.lit(m)).cast("int")
    if scheme == "hash":
        return F.pmod(F.xxhash64(v), F.lit(m)).cast("int")
    raise ValueError(f"unknown scheme {scheme!r}")


def local_part(v: Column, local_bits: int) -> Column:
    return v.bitwiseAND(F.lit((1 << local_bits) - 1))


def strand(v: Column, threads: int) -> Column:
    """The strand of a destination, so that different strands serve different owners' vertices."""
    return F.pmod(F.shiftright(v, 3), F.lit(threads)).cast("int")


def pack_dst(dst: Column, heavy_index: Column) -> Column:
    """A destination with the heavy index plus one in its spare high bits (0: light)."""
    return F.shiftleft(F.coalesce(heavy_index + 1, F.lit(0)).cast("long"), HEAVY_SHIFT).bitwiseOR(dst)


def unpack_dst(x: Column) -> tuple[Column, Column]:
    """Destination and heavy index (null: light) of a packed destination."""
    index = F.shiftrightunsigned(x, HEAVY_SHIFT)
    return x.bitwiseAND(F.lit((1 << HEAVY_SHIFT) - 1)), F.when(index > 0, (index - 1).cast("int"))


def word_id(v: Column) -> Column:
    return F.shiftright(v, 6)


def word_bit(v: Column) -> Column:
    """The vertex's bit in its 64-bit word; bit 63 is the sign bit, made by a shift and never by multiplication."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), v.bitwiseAND(F.lit(63)).cast("int"))


def in_words(words: Column, v: Column) -> Column:
    """Whether vertex ``v`` is in a set given as an array of words; false beyond its end."""
    word = F.get(words, F.shiftright(v, 6).cast("int"))
    return F.coalesce(F.call_function("shiftright", word, v.bitwiseAND(F.lit(63)).cast("int")).bitwiseAND(F.lit(1)) == 1, F.lit(False))


class WordSet:
    """A vertex set of the driver, a bit per id up to a bounded ``max_id``; plans take it as one array of words."""

    def __init__(self, max_id: int, *ids: np.ndarray | WordSet):
        self.bits = np.zeros((max_id >> 6) + 1, np.uint64)
        for x in ids:
            self.add(x)

    def add(self, ids: np.ndarray | WordSet) -> None:
        if isinstance(ids, WordSet):
            self.bits |= ids.bits
        else:
            np.bitwise_or.at(self.bits, ids >> 6, np.uint64(1) << (ids & 63).astype(np.uint64))

    def holds(self, ids: np.ndarray) -> np.ndarray:
        return (self.bits[ids >> 6] >> (ids & 63).astype(np.uint64)) & np.uint64(1) == 1

    def ids(self) -> np.ndarray:
        word = np.flatnonzero(self.bits)
        row, bit = np.nonzero(np.unpackbits(self.bits[word].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
        return word[row] * 64 + bit

    def column(self, spark: SparkSession) -> Column:
        """The words as a one-row subquery, which runs once per plan and is no column of any row."""
        return spark.createDataFrame(pa.table({"words": pa.array([self.bits.view(np.int64)], pa.list_(pa.int64()))})).scalar()
