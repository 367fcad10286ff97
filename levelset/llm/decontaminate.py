"""Benchmark decontamination by the q-gram lemma in overlapping diagonal bands.

Benchmark items are cut into overlapping windows. A document is contaminated by
an item when it holds a piece within the edit budget of one of the item's
windows. Two strings of n characters within e edits share at least
n + 1 - q (e + 1) q-grams whose diagonals differ by e at most, so q-grams shared
by text and item are counted per band of diagonals (bands overlap by e, so every
such piece lies whole in one), bands under the bound are dropped, and the rest
are verified by a banded alignment. The filter loses nothing: the result equals
that of a full alignment of every window with every text.

Texts and items are compared in lower case with runs of white space as one
blank. Items shorter than a window are one window with a budget in proportion,
which is none under 22 characters: those match exactly. An item shorter than one
q-gram shares none with any text and matches nothing.

Defined results. Null and empty texts and items match nothing. Rows that repeat
give rows each. Empty tables give empty results. Further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.llm.common import LOWER_AZ, append_text, cut, table, text_steps, unused

#: Production parameters: window length and step, edit budget of a full window, q-gram length.
WINDOW, STEP, EDITS, Q = 64, 16, 3, 10
#: Diagonals that a band adds to those before it.
BAND = 8
#: Characters of benchmark that one pass holds on every executor; a larger benchmark takes several passes.
PASS_CHARS = 16_000_000
#: Windows that one step of the alignment holds.
ALIGN_ROWS = 20_000

_MULTIPLIERS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)


def plain(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Compared code points of a text, and the place in the text of each."""
    low = text.lower()
    low = low if len(low) == len(text) else text.translate(LOWER_AZ)
    codes = np.frombuffer(low.encode("utf-32-le", "surrogatepass"), np.uint32)
    space = (codes <= 32) | (codes == 0xA0)
    keep = ~space
    keep[1:] |= ~space[:-1]
    at = np.flatnonzero(keep)
    out = codes[at].copy()
    out[space[at]] = 32
    return out, at


def gram_hashes(codes: np.ndarray, q: int = Q) -> np.ndarray:
    """A 64-bit hash of the q-gram at each place, built from hashes of power-of-two lengths."""
    if len(codes) < q:
        return np.zeros(0, np.uint64)
    level, size, done, out = codes.astype(np.uint64) + np.uint64(1), 1, 0, None
    for k in range(q.bit_length()):
        if q & size:
            part = level[done : done + len(codes) - q + 1]
            out = part.copy() if out is None else (out ^ (out >> np.uint64(29))) * np.uint64(_MULTIPLIERS[k]) + part
            done += size
        level = (level[:-size] ^ (level[:-size] >> np.uint64(31))) * np.uint64(_MULTIPLIERS[k]) + level[size:]
        size *= 2
    return out ^ (out >> np.uint64(32))


class Index:
    """Windows and q-grams of a benchmark (or of one pass of it)."""

    def __init__(self, items: list[tuple], window: int, step: int, edits: int, q: int):
        self.q, self.ids = q, []
        grams, owner, place, win_item, win_at, win_n, win_e, texts, need = [], [], [], [], [], [], [], [], []
        for item_id, text in items:
            codes, _ = plain((text or "").strip())
            if len(codes) < q:
                continue
            k = len(self.ids)
            n = min(window, len(codes))
            e = edits * n // window
            starts = sorted({*range(0, len(codes) - n + 1, step), len(codes) - n})
            h = gram_hashes(codes, q)
            grams.append(h), owner.append(np.full(len(h), k)), place.append(np.arange(len(h)))
            win_item += [k] * len(starts)
            win_at += starts
            win_n += [n] * len(starts)
            win_e += [e] * len(starts)
            texts += [np.pad(codes[s : s + n], (0, window - n)) for s in starts]
            need.append(max(1, n + 1 - q * (e + 1)))
            self.ids.append(item_id)
        join = lambda x: np.concatenate(x) if x else np.zeros(0, np.int64)
        h, owner, place = join(grams).astype(np.uint64), join(owner).astype(np.int64), join(place).astype(np.int64)
        order = np.argsort(h, kind="stable")
        self.grams, first = np.unique(h[order], return_index=True)
        self.first = np.append(first, len(h))
        self.owner, self.place = owner[order], place[order]
        self.need = np.asarray(need, np.int64)
        self.edits = edits
        self.win_item, self.win_at, self.win_n, self.win_e = (np.asarray(x, np.int64) for x in (win_item, win_at, win_n, win_e))
        self.win_first = np.searchsorted(self.win_item, np.arange(len(self.ids) + 1))
        self.texts = np.stack(texts).astype(np.uint32) if texts else np.zeros((0, window), np.uint32)
        self.sieve = np.zeros(1 << 20, bool)
        self.sieve[(self.grams >> np.uint64(44)).astype(np.int64)] = True

    def bands(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(item, band) pairs that hold enough shared q-grams."""
        h = gram_hashes(codes, self.q)
        at = np.flatnonzero(self.sieve[(h >> np.uint64(44)).astype(np.int64)])
        if not len(at) or not len(self.grams):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        k = np.minimum(np.searchsorted(self.grams, h[at]), len(self.grams) - 1)
        hit = self.grams[k] == h[at]
        at, k = at[hit], k[hit]
        n = self.first[k + 1] - self.first[k]
        to = np.repeat(self.first[k] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        item = self.owner[to]
        shift = 1 << 12  # keeps diagonals positive: items longer than this are handled below
        longest = int(self.place.max()) + 1
        shift = max(shift, longest)
        diagonal = np.repeat(at, n) - self.place[to] + shift
        band = diagonal // BAND
        both = np.flatnonzero((diagonal % BAND < self.edits) & (band > 0))  # also in the tail of the band before
        key = np.concatenate([item * (1 << 40) + band, item[both] * (1 << 40) + band[both] - 1])
        key, count = np.unique(key, return_counts=True)
        item, band = key >> 40, key & ((1 << 40) - 1)
        enough = count >= self.need[item]
        return item[enough], band[enough] * BAND - shift

    def verified(self, codes: np.ndarray) -> list[np.ndarray]:
        """(window, edits, place in the codes) of every window within its budget in some retained band."""
        item, low = self.bands(codes)
        per = self.win_first[item + 1] - self.win_first[item]
        window = np.repeat(self.win_first[item] - (np.cumsum(per) - per), per) + np.arange(int(per.sum()))
        start = np.repeat(low, per) + self.win_at[window]
        out = [self._aligned(codes, window[i : i + ALIGN_ROWS], start[i : i + ALIGN_ROWS]) for i in range(0, len(window), ALIGN_ROWS)]
        return [np.concatenate(x) for x in zip(*out)] if out else [np.zeros(0, np.int64)] * 3

    def _aligned(self, codes: np.ndarray, window: np.ndarray, start: np.ndarray):
        width = BAND + self.edits
        k = np.arange(width)
        cost = np.zeros((len(window), width), np.int16)
        n, final = self.win_n[window], np.full((len(window), width), 9999, np.int16)
        for r in range(int(n.max()) if len(n) else 0):
            at = start[:, None] + r + k
            inside = (at >= 0) & (at < len(codes))
            same = (codes[np.clip(at, 0, len(codes) - 1)] == self.texts[window, r][:, None]) & inside
            step = cost + ~same
            step[:, :-1] = np.minimum(step[:, :-1], cost[:, 1:] + 1)
            cost = (np.minimum.accumulate(step - k, axis=1) + k).astype(np.int16)
            done = n == r + 1
            final[done] = cost[done]
        best = final.argmin(axis=1)
        edits = final[np.arange(len(window)), best]
        good = edits <= self.win_e[window]
        return window[good], edits[good].astype(np.int64), (start + best)[good]


def _found(index: Index, keys: list, texts: list[str]) -> dict:
    out: dict = {k: [] for k in ("doc_id", "item_id", "windows", "of_windows", "edits", "start", "end")}
    if not index.ids:
        return out
    parts = [plain(t) for t in texts]
    gap = np.zeros(index.q, np.uint32)
    begin = np.cumsum([0] + [len(c) + index.q for c, _ in parts])
    codes = np.concatenate([x for c, _ in parts for x in (c, gap)]) if parts else np.zeros(0, np.uint32)
    window, edits, place = index.verified(codes)
    if not len(window):
        return out
    middle = np.clip(place + index.win_n[window] // 2, 0, len(codes) - 1)
    doc, item = np.searchsorted(begin, middle, side="right") - 1, index.win_item[window]
    order = np.lexsort((edits, window, item, doc))
    doc, item, window, edits, place = doc[order], item[order], window[order], edits[order], place[order]
    cuts = np.flatnonzero(np.concatenate(([True], (doc[1:] != doc[:-1]) | (item[1:] != item[:-1]))))
    for a, b in zip(cuts, [*cuts[1:], len(doc)]):
        d, i = int(doc[a]), int(item[a])
        where = parts[d][1]
        low = int(np.clip(place[a:b].min() - begin[d], 0, len(where) - 1))
        high = int(np.clip((place[a:b] + index.win_n[window[a:b]]).max() - begin[d] - 1, 0, len(where) - 1))
        out["doc_id"].append(keys[d])
        out["item_id"].append(index.ids[i])
        out["windows"].append(len(np.unique(window[a:b])))
        out["of_windows"].append(int(index.win_first[i + 1] - index.win_first[i]))
        out["edits"].append(int(edits[a:b].min()))
        out["start"].append(int(where[low]))
        out["end"].append(int(where[high]) + 1)
    return out


def _each_pass(docs: DataFrame, benchmark: DataFrame, work, *parameters) -> DataFrame:
    """Union of ``work(docs, index)`` over indexes that hold the benchmark together, each of a bounded number of characters.

    Where there are several, each pass is cut before the next is built, so driver and executors hold one index at a time.
    """
    spark = docs.sparkSession
    size = benchmark.agg(F.sum(F.length("text"))).first()[0] or 0
    passes = -(-int(size) // PASS_CHARS) or 1
    out = None
    for k in range(passes):
        part = benchmark.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(passes)) == k)
        items = sorted([(r[0], r[1]) for r in part.select("item_id", "text").collect()], key=repr)
        held = spark.sparkContext.broadcast(Index(items, *parameters))
        rows = work(docs, held)
        if passes > 1:
            rows = cut(rows)
            held.destroy()
        out = rows if out is None else out.unionByName(rows)
    return out


def contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, step: int = STEP, edits: int = EDITS, q: int = Q) -> DataFrame:
    """doc_id, item_id, windows found, of_windows, fewest edits, start and end (code points) per document and item that match.

    The benchmark goes to the executors in passes of a bounded number of characters.
    """
    if window + 1 - q * (edits + 1) < 1:
        raise ValueError("the bound would be no filter: take a longer window, a shorter q or fewer edits")
    kinds = dict(docs.dtypes)["doc_id"], dict(benchmark.dtypes)["item_id"]
    schema = f"doc_id {kinds[0]}, item_id {kinds[1]}, windows long, of_windows long, edits long, start long, end long"
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def found(docs: DataFrame, held) -> DataFrame:
        def run(batches):
            for batch in batches:
                for s in text_steps(batch, "_text"):
                    rows = _found(held.value, s.column(0).to_pylist(), [t or "" for t in s.column(1).to_pylist()])
                    yield pa.RecordBatch.from_arrays([pa.array(rows[f.name], type=f.type) for f in arrow], schema=arrow)

        return docs.select(F.col("doc_id").alias("_key"), F.col("text").alias("_text")).mapInArrow(run, schema)

    return _each_pass(docs, benchmark, found, window, step, edits, q)


def op3_decontaminate(spark, sf_dir):
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def clean_documents(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Rows of ``docs`` that no benchmark item matches.

    One pass marks rows where they stand. Several passes give digests of the texts they find, and a last join takes those texts out.
    """
    size = benchmark.agg(F.sum(F.length("text"))).first()[0] or 0
    name = unused(docs, "_contaminated")

    def marked(docs: DataFrame, held) -> DataFrame:
        def hit(texts: list[str]) -> list[bool]:
            found = set(_found(held.value, list(range(len(texts))), texts)["doc_id"])
            return [k in found for k in range(len(texts))]

        return append_text(docs, hit, name, "boolean")

    if size <= PASS_CHARS:
        return _each_pass(docs, benchmark, marked, WINDOW, STEP, EDITS, Q).where(~F.col(name)).drop(name)
    digest = F.sha2(F.coalesce("text", F.lit("")), 256)
    hits = _each_pass(docs.select("text"), benchmark, lambda d, held: marked(d, held).where(name).select(digest.alias(name)).distinct(), WINDOW, STEP, EDITS, Q)
    return docs.withColumn(name, digest).join(hits.distinct(), name, "left_anti").select(*docs.columns)
