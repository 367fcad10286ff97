"""Coalesced and difference-coded messages (M11, M31, M33-M35): closed-form sizes, and the codec itself."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from levelset.functions.ids import local_part

#: Bytes of a header, of an uncompressed entry, of the short and the long compressed entry, and the largest short difference.
HEADER, RAW, SHORT, LONG, SMALL = 8, 6, 4, 8, 127
CHANNEL = ("level", "from_node", "to_node")


#: Orders in which a channel's entries are coded: by destination, or as a scan of the sources meets them.
ORDERS = {"dst": ("d", "s"), "scan": ("s", "d")}


def sized(messages: DataFrame, local_bits: int, swap: bool = False, order: str = "dst") -> DataFrame:
    """Remote messages with local ids and the size of each entry when differences ignore packet ends.

    ``swap`` exchanges the ends, for messages that travel upward.
    """
    d, s = ("src", "dst") if swap else ("dst", "src")
    m = messages.where("from_node <> to_node").select(*CHANNEL, local_part(F.col(d), local_bits).alias("d"), local_part(F.col(s), local_bits).alias("s"))
    before = F.lag("d").over(Window.partitionBy(*CHANNEL).orderBy(*ORDERS[order]))
    return m.withColumn("size", F.when(before.isNull() | (F.col("d") - before).between(0, SMALL), SHORT).otherwise(LONG))


def packets(messages: DataFrame, local_bits: int, packet_bytes: int = 512, codec: str = "delta", swap: bool = False, order: str = "dst") -> DataFrame:
    """level, from_node, to_node, packet_no, entries, bytes.

    A packet is closed by the bytes before an entry; its first entry is coded against the
    header's base and so is short. ``packet_bytes=0`` sends every entry alone.
    """
    rows = sized(messages, local_bits, swap, order)
    if codec == "raw":
        rows = rows.withColumn("size", F.lit(RAW))
    if packet_bytes == 0:
        return rows.groupBy(*CHANNEL).agg(F.count("*").alias("entries")).select(*CHANNEL, F.col("entries").alias("packets"), "entries", (F.col("entries") * (HEADER + RAW)).alias("bytes"))
    room = packet_bytes - HEADER - LONG
    w = Window.partitionBy(*CHANNEL).orderBy(*ORDERS[order]).rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("packet_no", F.floor(F.coalesce(F.sum("size").over(w), F.lit(0)) / room))
    first = F.row_number().over(Window.partitionBy(*CHANNEL, "packet_no").orderBy(*ORDERS[order])) == 1
    size = F.when(first & F.lit(codec != "raw"), SHORT).otherwise(F.col("size"))
    per = rows.withColumn("size", size).groupBy(*CHANNEL, "packet_no").agg(F.count("*").alias("entries"), (F.sum("size") + HEADER).alias("bytes"))
    if codec == "auto":
        per = per.withColumn("bytes", F.least("bytes", F.col("entries") * RAW + HEADER))
    return per.withColumn("packets", F.lit(1).cast("long"))


def bytes_per_edge(messages: DataFrame, local_bits: int, packet_bytes: int = 512, codec: str = "delta", swap: bool = False, order: str = "dst") -> DataFrame:
    """level, edges, packets, bytes, bytes_per_edge."""
    p = packets(messages, local_bits, packet_bytes, codec, swap, order).groupBy("level").agg(F.sum("entries").alias("edges"), F.sum("packets").alias("packets"), F.sum("bytes").cast("long").alias("bytes"))
    return p.withColumn("bytes_per_edge", F.round(F.col("bytes") / F.col("edges"), 6))


def delta_sizes(messages: DataFrame, local_bits: int, swap: bool = False) -> DataFrame:
    """level, short_entries, long_entries."""
    short = (F.col("size") == SHORT).cast("long")
    return sized(messages, local_bits, swap).groupBy("level").agg(F.sum(short).alias("short_entries"), F.sum(1 - short).alias("long_entries"))


# The codec: header (from u16, used u16, base u32); a short entry is 32 bits, flag 0, source 24, difference 7;
# a long one is 64 bits, flag 1, source 24, destination 24.


def encode(d: np.ndarray, s: np.ndarray, origin: int, packet_bytes: int = 512) -> list[bytes]:
    """Packets of (destination, source) local ids in order; ids are below 2^24."""
    out: list[bytes] = []
    body, base, last = bytearray(), 0, 0
    for x, y in zip(d.tolist(), s.tolist()):
        size = SHORT if body and 0 <= x - last <= SMALL or not body else LONG
        if body and len(body) + size + HEADER > packet_bytes:
            out.append(_packet(origin, base, body))
            body, size = bytearray(), SHORT
        if not body:
            base = last = x
        body += (y << 8 | (x - last)).to_bytes(4, "little") if size == SHORT else (1 << 7 | y << 8 | x << 32).to_bytes(8, "little")
        last = x
    if body:
        out.append(_packet(origin, base, body))
    return out


def _packet(origin: int, base: int, body: bytearray) -> bytes:
    return origin.to_bytes(2, "little") + len(body).to_bytes(2, "little") + base.to_bytes(4, "little") + bytes(body)


def decode(packet: bytes) -> list[tuple[int, int]]:
    """(destination, source) pairs of a packet."""
    used, last = int.from_bytes(packet[2:4], "little"), int.from_bytes(packet[4:8], "little")
    at, out = HEADER, []
    while at < HEADER + used:
        x = int.from_bytes(packet[at : at + 4], "little")
        if x & 128:
            last, y, at = int.from_bytes(packet[at + 4 : at + 8], "little"), x >> 8, at + 8
        else:
            last, y, at = last + (x & 127), x >> 8, at + 4
        out.append((last, y))
    return out


def encoded(messages: DataFrame, local_bits: int, packet_bytes: int = 512) -> DataFrame:
    """level, from_node, to_node, payload: the packets of each channel, filled greedily in order of destination.

    A channel's messages are sorted by Spark and coded as they pass, so no channel is held whole.
    """
    if local_bits > 24:
        raise ValueError("the codec holds 24 local bits")
    m = messages.where("from_node <> to_node").select(*CHANNEL, local_part(F.col("dst"), local_bits).alias("d"), local_part(F.col("src"), local_bits).alias("s"))
    dealt = m.repartition(*CHANNEL).sortWithinPartitions(*CHANNEL, "d", "s")
    schema = pa.schema([("level", pa.int32()), ("from_node", pa.int32()), ("to_node", pa.int32()), ("payload", pa.binary())])

    def run(batches):
        for b in batches:
            t = {n: b.column(n).to_numpy(zero_copy_only=False) for n in ("level", "from_node", "to_node", "d", "s")}
            key = np.stack([t["level"], t["from_node"], t["to_node"]])
            cuts = np.flatnonzero(np.concatenate(([True], (key[:, 1:] != key[:, :-1]).any(axis=0)))) if len(t["d"]) else []
            rows = [(int(t["level"][a]), int(t["from_node"][a]), int(t["to_node"][a]), p) for a, z in zip(cuts, [*cuts[1:], len(t["d"])]) for p in encode(t["d"][a:z], t["s"][a:z], int(t["from_node"][a]), packet_bytes)]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(schema)], schema=schema)

    return dealt.mapInArrow(run, "level int, from_node int, to_node int, payload binary")


def decoded(packed: DataFrame) -> DataFrame:
    """level, from_node, to_node, d, s of all packets."""
    schema = pa.schema([("level", pa.int32()), ("from_node", pa.int32()), ("to_node", pa.int32()), ("d", pa.int64()), ("s", pa.int64())])

    def run(batches):
        for b in batches:
            rows = [(lv, f, t, d, s) for lv, f, t, p in zip(*(b.column(n).to_pylist() for n in ("level", "from_node", "to_node", "payload"))) for d, s in decode(p)]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(schema)], schema=schema)

    return packed.select("level", "from_node", "to_node", "payload").mapInArrow(run, "level int, from_node int, to_node int, d bigint, s bigint")


