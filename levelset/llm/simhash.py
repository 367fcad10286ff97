"""SimHash near-duplicates by tiled exact comparison.

Every text becomes a 64-bit fingerprint. Distinct fingerprints are dealt to
tiles: with a radius of 4 and five bit blocks, two linked fingerprints agree in
one block at least, so tiles of equal block values hold every linked pair. A
tile is compared exactly, all against all, with numpy exclusive-or and bit
counts in population-count order; rows whose population counts differ beyond
the radius are skipped, and tiles that grow too large are split into pairs of
population-count ranges of which only near ones are formed. A tile gives a
spanning forest of its links, never its pairs, and components of all forests
are found by distributed rounds.

Defined results. Null and empty texts have fingerprint zero, linked like any
other. Rows that repeat (or share a doc_id) are rows of the result. An empty
table gives an empty result. Further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.operators.components import connected_components, heavy_keys, looked_up
from levelset.llm.common import append_text, cut, per_text, table, unused

#: Production parameters: words a shingle, hash seed, linked at so many differing bits.
SHINGLE, SEED, RADIUS = 4, 42, 4
#: (first bit, bits) of the blocks; RADIUS + 1 of them.
BLOCKS = ((0, 13), (13, 13), (26, 13), (39, 13), (52, 12))
#: Fingerprints that a tile may hold before it is split, and rows that a bin of tiles should hold.
TILE_ROWS, BIN_ROWS = 4096, 40_000


def shingle_hashes(text: str, k: int = SHINGLE, seed: int = SEED) -> list[int]:
    """XXH64 of each run of ``k`` words, blank-joined, A-Z lower-cased; of all words where there are fewer."""
    words = text.encode().lower().split()
    if not words:
        return []
    line, digest = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= k:
        return [digest(line, seed)]
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[: -k] + 1)).tolist()
    return [digest(line[s:e], seed) for s, e in zip(starts, ends[k - 1 :].tolist())]


def _fingerprints(keys: list, texts: list[str], k: int, seed: int) -> dict:
    each = [shingle_hashes(t, k, seed) for t in texts]
    n = np.array([len(x) for x in each], np.int64)
    out = np.zeros(len(each), np.uint64)
    if n.sum():
        h = np.fromiter((v for x in each for v in x), np.uint64, int(n.sum()))
        full = np.flatnonzero(n)
        at = np.concatenate(([0], np.cumsum(n[full])[:-1]))
        for b in range(64):
            ones = np.add.reduceat(((h >> np.uint64(b)) & np.uint64(1)).astype(np.int32), at)
            out[full] |= (2 * ones > n[full]).astype(np.uint64) << np.uint64(b)
    return {"doc_id": keys, "fp": out.view(np.int64)}


def fingerprints(docs: DataFrame, k: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """doc_id and fp (the fingerprint's bits as a long) for every row."""
    return per_text(docs, lambda keys, texts: _fingerprints(keys, texts, k, seed), f"doc_id {dict(docs.dtypes)['doc_id']}, fp long")


def _joined(label: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
    """Union of rows i and j, in place; labels are row numbers that only fall."""
    while True:
        a, b = label[i], label[j]
        new = a != b
        if not new.any():
            return
        i, j, a, b = i[new], j[new], a[new], b[new]
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while True:
            up = label[label]
            if (up == label).all():
                break
            label[:] = up


def _forest(cell: np.ndarray, fp: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links (fingerprint, smallest of its group) that span what is linked within each cell."""
    bits = fp.view(np.uint64)
    ones = np.bitwise_count(bits).astype(np.int16)
    order = np.lexsort((ones, cell))
    cell, fp, bits, ones = cell[order], fp[order], bits[order], ones[order]
    label = np.arange(len(fp))
    at = np.arange(len(fp))  # rows that still have a partner ``far`` places on
    far = 1
    while True:
        at = at[at + far < len(fp)]
        to = at + far
        near = (cell[at] == cell[to]) & (ones[to] - ones[at] <= radius)
        at, to = at[near], to[near]  # cells and counts are in order: who has no partner here has none farther on
        if not len(at):
            break
        hit = np.bitwise_count(bits[at] ^ bits[to]) <= radius
        if hit.any():
            _joined(label, at[hit], to[hit])
        far += 1
    member = label != np.arange(len(fp))
    return fp[member], fp[label[member]]


def links(distinct: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(a, b) links between distinct fingerprints: a spanning forest per tile, at most one row per fingerprint and block."""
    fp = F.col("fp")
    tile = F.explode(F.array(*[F.shiftrightunsigned(fp, at).bitwiseAND(F.lit((1 << n) - 1)) + F.lit(k << 16) for k, (at, n) in enumerate(BLOCKS)]))
    rows = distinct.select("fp", F.bit_count(fp).alias("ones"), tile.alias("tile"))
    sizes = rows.groupBy("tile").agg(F.count("*").alias("rows_of_tile")).where(F.col("rows_of_tile") > TILE_ROWS)
    rows = rows.join(sizes, "tile", "left")
    # A tile beyond the limit becomes pairs of parts; a part is a range of population counts and a salt.
    width = radius + 1
    salts = F.ceil(F.col("rows_of_tile") / TILE_ROWS).cast("long")
    part = F.floor(F.col("ones") / width).cast("long") * salts + F.pmod(F.xxhash64("fp"), salts)
    others = F.sequence((F.floor(F.col("ones") / width).cast("long") - 1) * salts, (F.floor(F.col("ones") / width).cast("long") + 2) * salts - 1)
    cells = F.transform(others, lambda o: F.xxhash64(F.col("tile"), F.least(F.col("part"), o), F.greatest(F.col("part"), o)))
    cells = F.when(F.col("rows_of_tile").isNull(), F.array(F.col("tile").cast("long"))).otherwise(cells)
    rows = rows.withColumn("part", part).select("fp", F.explode(cells).alias("cell"))
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def compare(t: pa.Table) -> pa.Table:
        a, b = _forest(t["cell"].to_numpy(), t["fp"].to_numpy(), radius)
        return pa.Table.from_arrays([pa.array(a), pa.array(b)], schema=schema)

    spark = distinct.sparkSession
    bins = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-5 * distinct.count() // BIN_ROWS))
    return rows.withColumn("bin", F.pmod(F.xxhash64("cell"), F.lit(bins))).groupBy("bin").applyInArrow(compare, "a long, b long")


def _grouped(docs: DataFrame, k: int = SHINGLE, seed: int = SEED, radius: int = RADIUS) -> tuple[DataFrame, DataFrame]:
    """(doc_id, fp) of every row, and (fp, first_id, component) of every fingerprint, with the smallest doc_id that has it."""
    rows = cut(fingerprints(docs, k, seed))
    distinct = cut(rows.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    groups = connected_components(links(distinct, radius)).select(F.col("vertex").alias("fp"), "component")
    return rows, distinct.join(groups, "fp", "left").withColumn("component", F.coalesce("component", "fp"))


def near_duplicates(docs: DataFrame, k: int = SHINGLE, seed: int = SEED, radius: int = RADIUS) -> DataFrame:
    """doc_id, fingerprint (16 hexadecimal digits), component_id for every row of ``docs``.

    A component of many fingerprints, or a fingerprint of many rows, is one key of a join: such keys are
    few (``heavy_keys``), so their values are broadcast and their rows stay where they are.
    """
    rows, known = _grouped(docs, k, seed, radius)
    known = cut(known)
    first = known.groupBy("component").agg(F.min("first_id").alias("component_id"))
    hot = heavy_keys(known, "component", known.count())
    known = cut(looked_up(known.select("fp", "component"), "component", first, hot).select("fp", "component_id"))
    found = looked_up(rows, "fp", known, heavy_keys(rows, "fp", rows.count()))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op10_simhash(spark, sf_dir):
    return near_duplicates(table(spark, sf_dir, "documents"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` with one row for each component: the row of its smallest doc_id (of equal ids, one with the least fingerprint).

    Rows without a doc_id cannot be named and all stay. Only ids travel to find the rows; the texts are dealt once, by doc_id, for the last join.
    Where texts of different fingerprints share a doc_id, the fingerprints are made again and rows are named by both.
    """
    rows, known = _grouped(docs)
    firsts = known.where("first_id is not null").groupBy("component").agg(F.min(F.struct("first_id", "fp")).alias("first"))
    named = docs.where("doc_id is not null")
    shared = rows.where("doc_id is not null").groupBy("doc_id").agg(F.min("fp").alias("least"), F.max("fp").alias("most")).where("least <> most")
    if shared.isEmpty():
        kept = named.join(firsts.select(F.col("first.first_id").alias("doc_id")), "doc_id", "left_semi").dropDuplicates(["doc_id"])
    else:
        fp = unused(docs, "_fp")
        named = append_text(named, lambda texts: _fingerprints([], texts, SHINGLE, SEED)["fp"], fp, "long")
        kept = named.join(firsts.select(F.col("first.first_id").alias("doc_id"), F.col("first.fp").alias(fp)), ["doc_id", fp], "left_semi").dropDuplicates(["doc_id", fp])
    return kept.select(*docs.columns).unionByName(docs.where("doc_id is null"))
