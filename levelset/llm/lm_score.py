"""Stupid-backoff scores of texts under n-gram counts of the corpus itself.

Counts of all n-grams up to the order are a table partitioned by n-gram hash,
and texts are scored by joining their exploded n-grams with it. Both sides move
as packed columns, one row per block of texts and partition: a block sends each
distinct n-gram once with its count in the block, the partition adds them up,
and sends the totals back in the same order, where they are summed per text. So
a frequent n-gram costs a partition one entry per block, however often it
stands, and no text ever meets a hot key.

A text is scored against the others: its own occurrences are taken off every
count. A word after its context scores log(count / context count); where the
longer n-gram occurs nowhere else, the context is cut by a word at the price of
log(0.4). A word that occurs nowhere else counts as one. The score is the mean
over the text's words.

N-grams are told apart by 48 bits beside the partition's own; with 48
partitions and 250 million n-grams about one pair is expected to collide.
``relational_scores`` is the same with one row per n-gram and text and the
n-grams themselves as keys; it moves many times the input (see the README), so
the packed form is the main one and this one its measure.

Defined results. Null and empty texts: no words, null score. Rows that repeat
are texts each, so copies vouch for each other. An empty table gives an empty
result. Further columns are ignored. The input must be a table or checkpoint:
it is read twice and must come in the same pieces (a check fails otherwise).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from levelset.llm.common import ascii_lower, cut, table, text_steps
from levelset.operators.components import heavy_keys, looked_up

#: Production parameters: longest n-gram, price of cutting a context.
ORDER, BACKOFF = 3, 0.4
#: Characters of a block, and of corpus for each partition of the count table.
BLOCK_CHARS, PARTITION_CHARS = 10_000_000, 20_000_000
_MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)


def _packed(values: np.ndarray) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(values.astype("<u4" if values.max(initial=0) < 1 << 32 else "<u8").tobytes())


def _unpacked(data: bytes, n: int) -> np.ndarray:
    raw = zstandard.ZstdDecompressor().decompress(data)
    return np.frombuffer(raw, "<u4" if len(raw) == 4 * n else "<u8").astype(np.int64)


def _distinct(key: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of the distinct keys: where each stands first, which one is at each place, and how often each occurs."""
    order = np.argsort(key, kind="stable").astype(np.int32)
    ranked = key[order]
    new = np.concatenate((np.ones(min(1, len(key)), bool), ranked[1:] != ranked[:-1]))
    del ranked
    which = np.empty(len(key), np.int32)
    which[order] = np.cumsum(new, dtype=np.int32) - 1
    begin = np.flatnonzero(new)
    return order[begin], which, np.diff(np.append(begin, len(key)))


class Grams:
    """The n-grams of a block of texts: distinct ones with hash and count, and which stands at each place."""

    def __init__(self, texts: list[bytes], order: int):
        place: dict[bytes, int] = {}
        put = place.setdefault
        self.lengths = np.zeros(len(texts), np.int64)
        parts = []
        for k, t in enumerate(texts):
            ws = t.split()
            self.lengths[k] = len(ws)
            parts.append(np.fromiter((put(w, len(place)) for w in ws), np.int32, len(ws)))
        level = np.concatenate(parts) if parts else np.zeros(0, np.int32)
        del parts
        self.text = np.repeat(np.arange(len(texts), dtype=np.int32), self.lengths)
        self.at = (np.arange(len(level)) - np.repeat(np.cumsum(self.lengths) - self.lengths, self.lengths)).astype(np.int32)
        words = np.fromiter((xxhash.xxh64_intdigest(w) for w in place), np.uint64, len(place))
        place.clear()
        hashes, counts = [words], [np.bincount(level, minlength=len(words)).astype(np.int64)]
        self.of: list[np.ndarray] = [level]  # per order: index of the n-gram that ends at each place (-1: none)
        last, last_hash = level, words
        base, self.bases = 0, [0]
        for n in range(1, order):
            ends = np.flatnonzero(self.at >= n).astype(np.int32)
            first, inv, count = _distinct(last[ends - 1].astype(np.int64) * max(1, len(words)) + level[ends])
            h = last_hash[last[ends - 1][first]] * np.uint64(_MIX[0]) + words[level[ends][first]] + np.uint64(n)
            h = (h ^ (h >> np.uint64(29))) * np.uint64(_MIX[1])
            h ^= h >> np.uint64(32)
            base += len(hashes[-1])
            self.bases.append(base)
            hashes.append(h)
            counts.append(count)
            last = np.full(len(level), -1, np.int32)
            last[ends] = inv
            last_hash = h
            self.of.append(last)
        self.hashes, self.counts = np.concatenate(hashes), np.concatenate(counts)

    def dealt(self, partitions: int) -> tuple[np.ndarray, np.ndarray]:
        """The n-grams in order of hash, and where each partition begins among them."""
        order = np.argsort(self.hashes).astype(np.int32)
        part = ((self.hashes[order] >> np.uint64(32)) * np.uint64(partitions) >> np.uint64(32)).astype(np.int32)  # ascends with the hash
        return order, np.searchsorted(part, np.arange(partitions + 1))

    def sums(self, totals: np.ndarray, order: int, backoff: float) -> tuple[np.ndarray, np.ndarray]:
        """Per text: the sum of logs without the corpus size, and how many words fell back to it."""
        others = []
        for n in range(order):
            of = self.of[n]
            there = np.flatnonzero(of >= 0)
            _, inv, own = _distinct(self.text[there].astype(np.int64) * (int(of.max(initial=0)) + 1) + of[there])
            rest = np.zeros(len(of), np.int64)
            rest[there] = totals[self.bases[n] + of[there]] - own[inv]
            others.append(rest)
        price, value = np.log(backoff), np.log(np.maximum(others[0], 1).astype(np.float64))
        single = np.ones(len(value), bool)
        # Prices of cut contexts only count where a longer context exists at all.
        value += price * np.minimum(self.at, order - 1)
        for n in range(1, order):
            seen = (self.at >= n) & (others[n] > 0)
            context = np.concatenate(([1], others[n - 1][:-1]))  # of the n-gram that ends a place before
            better = np.log(np.maximum(others[n], 1)) - np.log(np.maximum(context, 1)) + price * (np.minimum(self.at, order - 1) - n)
            value = np.where(seen, better, value)
            single &= ~seen
        k = len(self.lengths)
        return np.bincount(self.text, value, minlength=k), np.bincount(self.text, single, minlength=k)


def _name(piece: int, number: int, keys: list, texts: list[bytes]) -> int:
    """A block's name, from where it stands (equal blocks are blocks each) and from its texts (other pieces have other names)."""
    x = xxhash.xxh64(f"{piece}:{number}:".encode())
    for k, t in zip(keys, texts):
        x.update(f"{k}:{len(t)}:".encode())
        x.update(t)
    return int(np.uint64(x.intdigest()).view(np.int64))


def _blocks(batches):
    """(name, ids, texts) of the blocks of a partition, whose number is the rows' third column."""
    number = 0
    for batch in batches:
        for step in text_steps(batch, "text", BLOCK_CHARS):
            ids, texts = step.column(0), [(t or "").encode("utf-8", "surrogatepass").lower() for t in step.column(1).to_pylist()]
            yield _name(step.column(2)[0].as_py(), number, ids.to_pylist(), texts), ids, texts
            number += 1


MESSAGE = pa.schema([("block", pa.int64()), ("part", pa.int32()), ("n", pa.int64()), ("keys", pa.binary()), ("high", pa.binary()), ("counts", pa.binary())])


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(MESSAGE)], schema=MESSAGE)


def lm_scores(docs: DataFrame, order: int = ORDER, backoff: float = BACKOFF) -> DataFrame:
    """doc_id, n_words, n_backoff (words that fell back to their own frequency), score for every row of ``docs``."""
    spark = docs.sparkSession
    chars = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    partitions = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-int(chars) // PARTITION_CHARS))
    rows = docs.select(F.col("doc_id").alias("doc_id"), F.col("text").cast("string").alias("text"), F.spark_partition_id().alias("piece"))
    names = "block long, part int, n long, keys binary, high binary, counts binary"
    shift = np.uint64(max(0, 16 - (partitions - 1).bit_length()))  # 48 bits beside the partition's own
    id_kind = dict(docs.dtypes)["doc_id"]

    def ask(batches):
        for block, ids, texts in _blocks(batches):
            g = Grams(texts, order)
            deal, begin = g.dealt(partitions)
            keys = g.hashes[deal] >> shift
            counts, out = g.counts[deal], []
            for p in np.flatnonzero(np.diff(begin)).tolist():
                a, b = begin[p], begin[p + 1]
                steps = np.diff(keys[a:b], prepend=np.uint64(0))  # of ascending keys: 32 bits and a little, but for the first
                out.append((block, p, int(b - a), steps.astype("<u4").tobytes(), _packed(steps >> np.uint64(32)), _packed(counts[a:b])))
                if len(out) == 16:
                    yield _rows(out)
                    out = []
            if out:
                yield _rows(out)

    def add(t: pa.Table) -> pa.Table:
        n = t["n"].to_numpy()
        steps = [np.frombuffer(x.as_buffer(), "<u4").astype(np.int64) + (_unpacked(y.as_py(), k) << 32) for x, y, k in zip(t["keys"], t["high"], n.tolist())]
        key = np.concatenate([np.cumsum(x) for x in steps])
        del steps
        counts = np.concatenate([_unpacked(x.as_py(), k) for x, k in zip(t["counts"], n.tolist())])
        order_ = np.argsort(key)
        new = np.concatenate(([True], key[order_][1:] != key[order_][:-1]))
        group = np.cumsum(new) - 1
        total = np.zeros(len(key), np.int64)
        total[order_] = np.add.reduceat(counts[order_], np.flatnonzero(new))[group]
        ends = np.cumsum(n)
        return pa.Table.from_batches([_rows([(b, p, int(k), b"", b"", _packed(total[e - k : e])) for b, p, k, e in zip(t["block"].to_pylist(), t["part"].to_pylist(), n.tolist(), ends.tolist())])])

    def carry(batches):
        for block, ids, texts in _blocks(batches):
            lengths = np.array([len(t) for t in texts], np.int64)
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, pa.schema([("doc_id", ids.type)])) as w:
                w.write_batch(pa.RecordBatch.from_arrays([ids], names=["doc_id"]))
            head = len(lengths).to_bytes(8, "little") + lengths.tobytes() + sink.getvalue().to_pybytes()
            yield _rows([(block, -1, len(head), zstandard.ZstdCompressor(level=3).compress(b"".join(texts)), b"", head)])

    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    result = f"doc_id {id_kind}, n_words long, logs double, singles long"
    arrow = to_arrow_schema(StructType.fromDDL(result))

    def score(t: pa.Table) -> pa.Table:
        own = pc.equal(t["part"], -1)
        texts_of, replies = t.filter(own), t.filter(pc.invert(own)).sort_by("part")
        if texts_of.num_rows != 1:
            raise ValueError("the input came in other pieces when it was read again: checkpoint it first")
        head, data = texts_of["counts"][0].as_py(), zstandard.ZstdDecompressor().decompress(texts_of["keys"][0].as_py())
        k = int.from_bytes(head[:8], "little")
        lengths = np.frombuffer(head[8 : 8 + 8 * k], np.int64)
        ids = pa.ipc.open_stream(head[8 + 8 * k :]).read_all()["doc_id"].combine_chunks()
        ends = np.cumsum(lengths).tolist()
        g = Grams([data[e - n : e] for e, n in zip(ends, lengths.tolist())], order)
        deal, begin = g.dealt(partitions)
        totals = np.zeros(len(g.hashes), np.int64)
        for p, n, c in zip(replies["part"].to_pylist(), replies["n"].to_pylist(), replies["counts"]):
            totals[deal[begin[p] : begin[p + 1]]] = _unpacked(c.as_py(), n)
        logs, singles = g.sums(totals, order, backoff)
        return pa.Table.from_arrays([ids.cast(arrow.field(0).type), pa.array(g.lengths), pa.array(logs), pa.array(singles.astype(np.int64))], schema=arrow)

    replies = rows.mapInArrow(ask, names).groupBy("part").applyInArrow(add, names)
    texts = rows.mapInArrow(carry, names)
    partial = cut(texts.unionByName(replies).groupBy("block").applyInArrow(score, result))
    size = partial.agg(F.coalesce(F.sum("n_words"), F.lit(0)).alias("_corpus"))
    rest = F.greatest(F.col("_corpus") - F.col("n_words"), F.lit(1))
    mean = F.when(F.col("n_words") > 0, (F.col("logs") - F.col("singles") * F.ln(rest)) / F.col("n_words"))
    return partial.crossJoin(F.broadcast(size)).select("doc_id", "n_words", F.col("singles").alias("n_backoff"), F.round(mean, 6).alias("score"))


def _ending_at(n: int):
    """The n-gram that ends at a word, if there is one."""
    return lambda _, i: F.when(i >= n - 1, F.struct(F.lit(n).alias("n"), i.alias("at"), F.array_join(F.slice("_ws", i - n + 2, F.lit(n)), " ").alias("gram")))


def relational_scores(docs: DataFrame, order: int = ORDER, backoff: float = BACKOFF) -> DataFrame:
    """The rows of ``lm_scores``, from a table of counts joined to exploded n-grams; keys are exact.

    An n-gram is counted within its text before it is moved, so the count table adds one row per text; n-grams of
    very many texts are few and their counts broadcast (``heavy_keys``).
    """
    words = F.filter(F.split(ascii_lower(F.coalesce(F.col("text").cast("string"), F.lit(""))), "[ \\t\\n\\x0B\\f\\r]+"), lambda w: w != "")
    rows = docs.select(F.monotonically_increasing_id().alias("_row"), F.col("doc_id").alias("doc_id"), words.alias("_ws"))
    each = rows.select("_row", F.explode(F.concat(*[F.transform("_ws", _ending_at(n)) for n in range(1, order + 1)])).alias("g")).where("g is not null")
    own = each.groupBy("_row", "g.gram").agg(F.first("g.n").alias("n"), F.collect_list("g.at").alias("places"))
    own = cut(own)
    counts = own.groupBy("gram").agg(F.sum(F.size("places")).alias("total"))
    met = looked_up(own, "gram", counts, heavy_keys(own, "gram", own.count()))
    places = met.select("_row", "n", F.explode("places").alias("at"), (F.col("total") - F.size("places")).alias("others"))
    at = places.groupBy("_row", "at").agg(*[F.max(F.when(F.col("n") == n, F.col("others"))).alias(f"o{n}") for n in range(1, order + 1)])
    before, price = Window.partitionBy("_row").orderBy("at"), float(np.log(backoff))
    at = at.select("*", *[F.lag(f"o{n}").over(before).alias(f"c{n}") for n in range(1, order)])
    log = lambda c: F.ln(F.greatest(F.col(c), F.lit(1)))
    depth = F.least(F.col("at"), F.lit(order - 1))
    value, single = log("o1") + price * depth, F.lit(1)
    for n in range(2, order + 1):
        seen = F.coalesce(F.col(f"o{n}") > 0, F.lit(False))
        value, single = F.when(seen, log(f"o{n}") - log(f"c{n - 1}") + price * (depth - (n - 1))).otherwise(value), F.when(seen, F.lit(0)).otherwise(single)
    sums = at.groupBy("_row").agg(F.sum(value).alias("logs"), F.sum(single).alias("n_backoff"))
    out = rows.select("_row", "doc_id", F.size("_ws").cast("long").alias("n_words")).join(sums, "_row", "left")
    corpus = rows.agg(F.coalesce(F.sum(F.size("_ws")), F.lit(0)).alias("_corpus"))
    rest = F.greatest(F.col("_corpus") - F.col("n_words"), F.lit(1))
    mean = F.when(F.col("n_words") > 0, (F.col("logs") - F.col("n_backoff") * F.ln(rest)) / F.col("n_words"))
    return out.crossJoin(F.broadcast(corpus)).select("doc_id", "n_words", F.coalesce("n_backoff", F.lit(0)).alias("n_backoff"), F.round(mean, 6).alias("score"))


def op4_lm_score(spark, sf_dir):
    return lm_scores(table(spark, sf_dir, "documents"))
