"""Bytes of a search's channels, from a row per vertex and channel instead of one per message.

A channel's entries are coded in order of one of their ends, and an undirected vertex has all that names it in
its own list. So a list gives, per channel, how often its vertex stands there (``tallies``); only these
counts are exchanged, to ranges of vertices. A range sums up each of its channels without knowing what comes
before (``Stretch``), and the stretches of a channel are joined in order (``_joined``). No channel lies in one task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.config import SearchConfig
from levelset.functions.ids import WordSet, owner, word_bit, word_id
from levelset.operators.graph import Graph
from levelset.operators.wire import HEADER, LONG, RAW, SHORT, SMALL

#: Kinds of tallies: messages to the vertex; asked by it with its whole list, and up to its first hit; answers of it.
FORWARD, WHOLE, UPTO, ANSWER = range(4)
#: What is coded: all forward messages, one per node and vertex, those of light ends; probes and answers, all and of light ends.
SENT, FOLDED, LIGHT, ASKED, LIGHT_ASKED, ANSWERED, LIGHT_ANSWERED = range(7)
TALLY = pa.schema([("range", pa.int32()), ("vertex", pa.int64()), ("tag", pa.int64()), ("n", pa.int64()), ("light", pa.int64())])
STRETCH = pa.schema([("variant", pa.int32()), ("level", pa.int32()), ("from_node", pa.int32()), ("to_node", pa.int32()), ("range", pa.int32()), ("first", pa.int64()), ("last", pa.int64()), ("entries", pa.int64()), ("units", pa.int64()), ("size", pa.int32()), ("longs", pa.list_(pa.int64()))])
CODED = pa.schema([("variant", pa.int32()), ("level", pa.int32()), ("from_node", pa.int32()), ("to_node", pa.int32()), ("entries", pa.int64()), ("raw_bytes", pa.int64()), ("delta_bytes", pa.int64())])
#: Bytes and units (short entries) of a packet of 512 bytes up to which it takes another entry, and tallies that a task holds at once.
ROOM = 512 - HEADER - LONG
ROOM_UNITS = ROOM // SHORT
CHUNK = 1 << 18


def _ddl(schema: pa.Schema) -> str:
    kinds = {pa.int32(): "int", pa.int64(): "bigint"}
    return ", ".join(f"{f.name} {kinds.get(f.type, 'array<bigint>')}" for f in schema)


def _tag(kind, level, node):
    """Kind, level plus one (0: unreached) and the other end's node in one long."""
    return node << 34 | level << 2 | kind


def directions(tree: DataFrame, graph: Graph) -> dict[int, str]:
    """The direction of the vertex rule at each level, which needs no list."""
    levels = graph.degrees.join(tree.select(F.col("vertex").alias("src"), "level"), "src")
    left, out = graph.n, {}
    for level, n, e in sorted(levels.groupBy("level").agg(F.count("*"), F.sum("degree")).collect()):  # a row per level
        left -= n
        out[level] = "up" if e > left else "down"
    return out


def level_planes(tree: DataFrame, max_id: int, top: int) -> list[WordSet]:
    """Levels plus one (0: unreached) up to ``top`` as sets, one per binary digit: at most max_id / 64 rows come to the driver."""
    digits = range((top + 1).bit_length())
    digit = lambda k: F.bit_or(F.when((F.col("level") + 1).bitwiseAND(F.lit(1 << k)) != 0, word_bit(F.col("vertex"))).otherwise(0)).alias(f"p{k}")
    got = tree.groupBy(word_id(F.col("vertex")).alias("w")).agg(*[digit(k) for k in digits]).toArrow()
    planes = [WordSet(max_id) for _ in digits]
    for k, plane in enumerate(planes):
        plane.bits[got["w"].to_numpy()] = got[f"p{k}"].to_numpy().view(np.uint64)
    return planes


def _member(of: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Whether each of ``x`` is among the ascending ``of``."""
    return of[np.minimum(np.searchsorted(of, x), len(of) - 1)] == x if len(of) else np.zeros(len(x), bool)


def _heads(key: np.ndarray) -> np.ndarray:
    """Where runs of equal keys begin."""
    return np.flatnonzero(np.concatenate((np.ones(min(1, len(key)), bool), key[1:] != key[:-1])))


def _rows(bounds: np.ndarray, vertex, tag, n, light) -> pa.RecordBatch:
    at = np.searchsorted(bounds, vertex, side="right")
    return pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip((at, vertex, tag, n, light), TALLY)], schema=TALLY)


def _tallies_by_words(tree: DataFrame, graph: Graph, m: int, heavy: np.ndarray, ups: list[int], top: int, bounds: np.ndarray) -> DataFrame:
    """Tallies of whole lists, in the tasks that read them: levels are words that every task has whole."""
    bits, held = graph.local_bits(m), graph.spark.sparkContext.broadcast(level_planes(tree, graph.max_id, top))
    levels = np.arange(top + 3)
    whole = np.array([any(lv == 0 or lv - 2 > at for at in ups) for lv in levels])
    upto = np.isin(levels - 2, ups)

    def run(batches):
        level_of = lambda x: sum((p.holds(x).astype(np.int64) << k for k, p in enumerate(held.value)), np.zeros(len(x), np.int64))
        for b in batches:
            v, lists = b.column(0).to_numpy(), b.column(1)
            nbr, row = lists.flatten().to_numpy(), np.repeat(np.arange(len(v)), lists.value_lengths().to_numpy())
            own, node, lv, near = v >> bits, nbr >> bits, level_of(v), level_of(nbr)
            up = np.flatnonzero((near > 0) & (near == lv[row] - 1))
            up = up[_heads(row[up])]
            hit = np.full(len(v), -1)
            hit[row[up]] = up
            plain = ~_member(heavy, v)
            light = ~_member(heavy, nbr) & plain[row]
            far = np.flatnonzero(node != own[row])
            key = (row[far] * m + node[far]) * len(levels) + near[far]
            order = np.argsort(key, kind="stable")
            far, key = far[order], key[order]
            some = _heads(key)
            one = far[some]  # the smallest neighbour of a group
            sent = near[one] > 0
            yield _rows(bounds, v[row[one]][sent], _tag(FORWARD, near[one], node[one])[sent], np.diff(np.append(some, len(key)))[sent], light[one][sent].astype(np.int64))
            pair = _heads(key // len(levels))
            one, before = far[pair], far <= hit[row[far]]
            add = lambda x: np.add.reduceat(x.astype(np.int64), pair) if len(pair) else np.zeros(0, np.int64)
            n, nl, p, pl = add(np.ones(len(far))), add(light[far]), add(before), add(before & light[far])
            x = whole[lv[row[one]]]
            yield _rows(bounds, v[row[one]][x], _tag(WHOLE, lv[row[one]], node[one])[x], n[x], nl[x])
            x = upto[lv[row[one]]] & (p > 0)
            yield _rows(bounds, v[row[one]][x], _tag(UPTO, lv[row[one]], node[one])[x], p[x], pl[x])
            x = up[upto[lv[row[up]]] & (node[up] != own[row[up]])]
            order = np.lexsort((own[row[x]], near[x], nbr[x]))
            x = x[order]
            asker = own[row[x]]
            some = _heads((nbr[x] * len(levels) + near[x]) * m + asker)
            nl = np.add.reduceat(light[x].astype(np.int64), some) if len(some) else np.zeros(0, np.int64)
            yield _rows(bounds, nbr[x][some], _tag(ANSWER, near[x], asker)[some], np.diff(np.append(some, len(x))), nl)

    return graph.adjacency.select("src", "nbrs").mapInArrow(run, _ddl(TALLY))


def _tallies_by_joins(tree: DataFrame, graph: Graph, m: int, heavy: DataFrame, ups: list[int], bounds: np.ndarray) -> DataFrame:
    """The same for larger ids and cut lists: every neighbour meets its level by a join."""
    from levelset.operators.measures import ordered_edges

    bits = graph.local_bits(m)
    node = lambda c: owner(F.col(c), m, "block", bits).cast("long")
    mark = lambda c: F.broadcast(heavy.select(F.col("vertex").alias(c), F.lit(True).alias(f"{c}_heavy")))
    level = lambda c, name: tree.select(F.col("vertex").alias(c), (F.col("level") + 1).cast("long").alias(name))
    e = ordered_edges(graph).join(level("dst", "near"), "dst", "left").join(level("src", "lv"), "src", "left").join(mark("src"), "src", "left").join(mark("dst"), "dst", "left")
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long")).alias(c)
    e = e.select("src", "dst", "pos", zero("near"), zero("lv"), (F.col("src_heavy").isNull() & F.col("dst_heavy").isNull()).cast("long").alias("plain"), node("src").alias("own"), node("dst").alias("node"))
    first = e.where("near > 0 and near = lv - 1").groupBy("src").agg(F.min("pos").alias("hit"))
    e = e.join(first, "src", "left")
    far, before = e.where("own <> node"), (F.col("pos") <= F.col("hit")).cast("long")
    groups = far.groupBy("src", "lv", "near", "node").agg(F.count("*").alias("n"), F.sum("plain").alias("nl"), F.sum(F.coalesce(before, F.lit(0))).alias("p"), F.sum(F.coalesce(before * F.col("plain"), F.lit(0))).alias("pl"), F.min_by("plain", "dst").alias("one"))
    tag = lambda kind, lv, to: F.shiftleft(F.col(to), 34).bitwiseOR(F.shiftleft(F.col(lv), 2)).bitwiseOR(F.lit(kind).cast("long")).alias("tag")
    below = F.lit(False)
    for at in ups:
        below = below | (F.col("lv") == 0) | (F.col("lv") - 2 > at)
    claims = (F.col("lv") - 2).isin(ups) if ups else F.lit(False)
    parts = [
        groups.where("near > 0").select(F.col("src").alias("vertex"), tag(FORWARD, "near", "node"), "n", F.col("one").alias("light")),
        groups.where(below).select(F.col("src").alias("vertex"), tag(WHOLE, "lv", "node"), "n", F.col("nl").alias("light")),
        groups.where(claims & (F.col("p") > 0)).select(F.col("src").alias("vertex"), tag(UPTO, "lv", "node"), F.col("p").alias("n"), F.col("pl").alias("light")),
        far.where(claims & (F.col("pos") == F.col("hit"))).select(F.col("dst").alias("vertex"), tag(ANSWER, "near", "own"), "plain").groupBy("vertex", "tag").agg(F.count("*").alias("n"), F.sum("plain").alias("light")),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)

    def run(batches):
        for b in batches:
            yield _rows(bounds, *(b.column(k).to_numpy() for k in range(4)))

    return out.mapInArrow(run, _ddl(TALLY))


def tallies(tree: DataFrame, graph: Graph, heavy: DataFrame, m: int, ups: list[int], top: int, bounds: np.ndarray, bitmap_bits: int = SearchConfig.bitmap_bits) -> DataFrame:
    """range, vertex, tag, n, light: how often a vertex stands in a channel between different nodes, and how often with light ends.

    The other end of a channel is the tag's node. ``light`` of a FORWARD row says whether its smallest source and the vertex are light.
    """
    if graph.cut_lists or graph.max_id >= bitmap_bits:
        return _tallies_by_joins(tree, graph, m, heavy, ups, bounds)
    ids = np.sort(heavy.select("vertex").toArrow()["vertex"].to_numpy())  # lb rows
    return _tallies_by_words(tree, graph, m, ids, ups, top, bounds)


class Stretch:
    """A channel's entries within a range of vertices, summed up whatever comes before.

    Units count short entries. Only the size of the first entry depends on what comes before, so units are counted
    from behind it. ``longs`` has the long entries by the size of the entry before (0: the stretch's
    first) and by the units before, modulo a packet: from them follows how many open a packet, wherever packets begin.
    """

    def __init__(self):
        self.first = self.last = None
        self.entries = self.units = self.size = 0
        self.longs = np.zeros((3, ROOM_UNITS), np.int64)

    def extend(self, vertex: np.ndarray, n: np.ndarray) -> None:
        """Add vertices in ascending order, each standing ``n`` times."""
        some = n > 0
        vertex, n = vertex[some], n[some]
        self.entries += int(n.sum())
        if len(vertex) and self.first is None:
            self.first = self.last = int(vertex[0])
            self.units, self.size = int(n[0]) - 1, int(n[0] > 1)
            vertex, n = vertex[1:], n[1:]
        if not len(vertex):
            return
        size = np.where(np.diff(vertex, prepend=self.last) <= SMALL, 1, LONG // SHORT)
        units = size + n - 1
        after = self.units + np.cumsum(units)
        ends = np.where(n > 1, 1, size)  # the size of a vertex's last entry
        long = np.flatnonzero(size > 1)
        before = np.concatenate(([self.size], ends[:-1]))[long]
        self.longs += np.bincount(before * ROOM_UNITS + (after - units)[long] % ROOM_UNITS, minlength=self.longs.size).reshape(self.longs.shape)
        self.last, self.units, self.size = int(vertex[-1]), int(after[-1]), int(ends[-1])


def _stretches(bits: int, m: int, ups: list[int]):
    """A function of sorted batches of tallies that gives the stretches of each range."""

    def feed(known, variant, x, level, frm, to, vertex, n):
        channel = ((level * m + frm) * m + to)[x]
        order = np.argsort(channel, kind="stable")
        channel, vertex, n = channel[order], vertex[x][order], n[x][order]
        cuts = _heads(channel)
        for a, z in zip(cuts, [*cuts[1:], len(channel)]):
            known.setdefault((variant, int(channel[a])), Stretch()).extend(vertex[a:z], n[a:z])

    def take(known, parts):
        vertex, tag, n, light = (np.concatenate(x) for x in zip(*parts))
        kind, lv, node, own = tag & 3, tag >> 2 & 0xFFFFFFFF, tag >> 34, vertex >> bits
        forward = kind == FORWARD
        down = forward & ~np.isin(lv - 1, ups)
        feed(known, SENT, forward, lv - 1, node, own, vertex, n)
        feed(known, FOLDED, down, lv - 1, node, own, vertex, np.ones(len(n), np.int64))
        feed(known, LIGHT, down, lv - 1, node, own, vertex, light)
        for at in ups:
            asked = (kind == WHOLE) & ((lv == 0) | (lv - 2 > at)) | (kind == UPTO) & (lv - 2 == at)
            feed(known, ASKED, asked, np.full(len(lv), at), own, node, vertex, n)
            feed(known, LIGHT_ASKED, asked, np.full(len(lv), at), own, node, vertex, light)
        feed(known, ANSWERED, kind == ANSWER, lv - 1, node, own, vertex, n)
        feed(known, LIGHT_ANSWERED, kind == ANSWER, lv - 1, node, own, vertex, light)

    def close(known, at):
        rows = [(v, c // m // m, c // m % m, c % m, at, s.first, s.last, s.entries, s.units, s.size, s.longs.ravel()) for (v, c), s in known.items() if s.entries]
        return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(STRETCH)], schema=STRETCH)

    def run(batches):
        at, known, parts, kept = None, {}, [], 0
        for b in batches:
            where, *columns = (b.column(k).to_numpy() for k in range(5))
            cuts = _heads(where)
            for a, z in zip(cuts, [*cuts[1:], len(where)]):
                if at is not None and (where[a] != at or kept >= CHUNK):
                    take(known, parts)
                    parts, kept = [], 0
                    if where[a] != at:
                        yield close(known, at)
                        known = {}
                at, kept = int(where[a]), kept + z - a
                parts.append([x[a:z] for x in columns])
        if parts:
            take(known, parts)
            yield close(known, at)

    return run


def _joined(table: pa.Table) -> pa.Table:
    """The stretches of one channel, a row per range, as its entries and bytes."""
    rows = table.sort_by("range").to_pylist()
    off = size = entries = opened = 0
    last = None
    for r in rows:
        first = 1 if last is None or r["first"] - last <= SMALL else LONG // SHORT
        opened += first > 1 and off % ROOM_UNITS < size
        off, longs = off + first, np.array(r["longs"]).reshape(3, ROOM_UNITS)
        # An entry opens a packet if the units before it, less the size of the entry before, lie in another.
        opened += int(longs[0, 0]) * (off % ROOM_UNITS < first) + int(longs[1:, -off % ROOM_UNITS].sum() + longs[2, (1 - off) % ROOM_UNITS])
        off, size, last, entries = off + r["units"], r["size"] or first, r["last"], entries + r["entries"]
    delta = SHORT * (off - opened) + HEADER * ((off - size) // ROOM_UNITS + 1)
    raw = RAW * entries + HEADER * (RAW * (entries - 1) // ROOM + 1)
    key = [rows[0][k] for k in ("variant", "level", "from_node", "to_node")]
    return pa.Table.from_arrays([pa.array([x], f.type) for x, f in zip((*key, entries, raw, delta), CODED)], schema=CODED)


def coded_channels(tree: DataFrame, graph: Graph, heavy: DataFrame, m: int = 4, ranges: int | None = None, bitmap_bits: int = SearchConfig.bitmap_bits) -> tuple[DataFrame, list[int]]:
    """variant, level, from_node, to_node, entries, raw_bytes, delta_bytes of the channels between nodes, and the levels that go up by the vertex rule."""
    parts = int(graph.spark.conf.get("spark.sql.shuffle.partitions"))
    way = directions(tree, graph)
    ups, count = [x for x, d in way.items() if d == "up"], ranges or 4 * parts
    share = F.percentile_approx("src", F.array(*[F.lit(k / count) for k in range(1, count)]), F.lit(10 * count))
    bounds = np.unique(graph.degrees.agg(share).first()[0] or []).astype(np.int64) if count > 1 else np.zeros(0, np.int64)
    rows = tallies(tree, graph, heavy, m, ups, max(way, default=0), bounds, bitmap_bits)
    dealt = rows.repartition(parts, "range").sortWithinPartitions("range", "vertex")
    known = dealt.mapInArrow(_stretches(graph.local_bits(m), m, ups), _ddl(STRETCH))
    return known.groupBy("variant", "level", "from_node", "to_node").applyInArrow(_joined, _ddl(CODED)), ups
