"""Bytes of channels from counts per vertex, against the messages themselves."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from levelset.functions.ids import WordSet
from levelset.operators import channels as C
from levelset.operators import measures as M
from levelset.operators.graph import build_graph
from levelset.operators.heavy import heavy_search, heavy_set
from levelset.operators.search import search
from levelset.operators.wire import HEADER, LONG, RAW, SHORT, packets
from levelset.sources.graphs import pairs


def by_messages(tree, graph, heavy, m):
    """(variant, level, from_node, to_node): entries, raw bytes, bytes; from a row per message."""
    ups = [r[0] for r in M.level_profile(tree, graph).where("direction = 'up'").collect()]
    ids = [r[0] for r in heavy.select("vertex").collect()] or [-1]
    sent = M.forward_messages(tree, graph, m)
    folded = sent.where(~F.col("level").isin(ups) if ups else F.lit(True)).groupBy("level", "from_node", "to_node", "dst").agg(F.min("src").alias("src"))
    asked = M.probe_messages(tree, graph, m)
    light = lambda df: df.where(~F.col("src").isin(ids) & ~F.col("dst").isin(ids))
    kinds = {C.SENT: (sent, False), C.FOLDED: (folded, False), C.LIGHT: (light(folded), False), C.ASKED: (asked, True), C.LIGHT_ASKED: (light(asked), True), C.ANSWERED: (asked.where("answered"), False), C.LIGHT_ANSWERED: (light(asked.where("answered")), False)}
    out = {}
    for variant, (messages, swap) in kinds.items():
        for k, codec in enumerate(("raw", "delta")):
            per = packets(messages, graph.local_bits(m), codec=codec, swap=swap).groupBy("level", "from_node", "to_node").agg(F.sum("entries").alias("entries"), F.sum("bytes").alias("bytes"))
            for r in per.collect():
                out.setdefault((variant, r["level"], r["from_node"], r["to_node"]), [r["entries"], 0, 0])[1 + k] = r["bytes"]
    return {k: tuple(v) for k, v in out.items()}


def by_counts(*args, **options):
    coded, ups = C.coded_channels(*args, **options)
    rows = coded.collect()
    assert len({tuple(r)[:4] for r in rows}) == len(rows)
    return {tuple(r)[:4]: tuple(r)[4:] for r in rows}, ups


def graph_of(spark, edges, **options):
    return build_graph(spark.createDataFrame(edges, "a bigint, b bigint"), **options)


def dense(n=400, e=6000, seed=3):
    r = random.Random(seed)
    return [(min(r.randrange(n), r.randrange(n)), r.randrange(n)) for _ in range(e)] + [(n + 5, n + 6), (2 * n, 2 * n + 300)]


def gaps(seed=4):
    """Ids far apart, so that most entries are long."""
    r = random.Random(seed)
    ids = [r.randrange(1 << 20) for _ in range(700)]
    return [(ids[0], x) for x in ids[1:60]] + [(r.choice(ids), r.choice(ids)) for _ in range(3000)]


@pytest.mark.parametrize("edges, lb, m, ranges", [(dense(), 16, 4, None), (gaps(), 4, 4, 9), ([(1, 2)], 0, 2, 1)])
def test_counts_give_the_bytes_of_messages(spark, edges, lb, m, ranges):
    g = graph_of(spark, edges)
    tree, heavy = search(g).tree, heavy_set(g, lb)
    want = by_messages(tree, g, heavy, m)
    got, ups = by_counts(tree, g, heavy, m, ranges)
    assert got == want
    assert ups == sorted(r[0] for r in M.level_profile(tree, g).where("direction = 'up'").collect())
    assert by_counts(tree, g, heavy, m, ranges, bitmap_bits=0)[0] == want


def test_cut_lists_give_the_same_bytes(spark):
    g, cut = graph_of(spark, dense()), graph_of(spark, dense(), list_limit=40)
    assert cut.cut_lists
    tree = search(g).tree
    assert by_counts(tree, cut, heavy_set(g, 16), 4)[0] == by_messages(tree, g, heavy_set(g, 16), 4)


def test_the_graphs_of_these_tests_have_all_variants(spark):
    g = graph_of(spark, gaps())
    got, ups = by_counts(search(g).tree, g, heavy_set(g, 4), 4)
    assert {k[0] for k in got} == set(range(7)) and ups
    assert any(b > SHORT * e + HEADER for (e, _, b) in got.values())


@pytest.mark.parametrize("seed", range(8))
def test_stretches_join_into_the_channel(seed):
    r = np.random.default_rng(seed)
    vertex = np.unique(r.integers(0, 60_000, 2_000))
    n = r.integers(0, 3 if seed % 2 else 2, len(vertex))
    entries = np.repeat(vertex, n)
    size, no, total, base = [], 0, 0, 0
    for k, x in enumerate(entries):
        s = SHORT if not k or x - entries[k - 1] <= 127 else LONG
        opens = not k or base // 496 > no
        no = base // 496
        total, base = total + (SHORT + HEADER if opens else s), base + s
    cuts = np.sort(r.integers(0, len(vertex), seed * 4))
    rows = []
    for k, (v, c) in enumerate(zip(np.split(vertex, cuts), np.split(n, cuts))):
        s = C.Stretch()
        for a in range(0, len(v), 97):
            s.extend(v[a : a + 97], c[a : a + 97])
        if s.entries:
            rows.append((0, 0, 0, 1, k, s.first, s.last, s.entries, s.units, s.size, s.longs.ravel().tolist()))
    table = C.pa.Table.from_arrays([C.pa.array([x[k] for x in rows[::-1]], f.type) for k, f in enumerate(C.STRETCH)], schema=C.STRETCH)
    got = C._joined(table).to_pylist()[0]
    assert (got["entries"], got["delta_bytes"]) == (len(entries), total)
    assert got["raw_bytes"] == RAW * len(entries) + HEADER * (1 + RAW * (len(entries) - 1) // 496)


def test_techniques_in_turn_exchange_no_messages(spark, sf):
    """What is exchanged are counts: fewer rows than the graph has edges, though twelve sums over messages are asked for."""
    g = build_graph(pairs(spark, sf, "entity"))
    tree, heavy, sc = search(g).tree, heavy_set(g, 16), spark.sparkContext
    written = lambda: sum(s.shuffleWriteRecords() for s in (listed.apply(k) for listed in [stages()] for k in range(listed.size())))

    def stages():
        sc._jsc.sc().listenerBus().waitUntilEmpty()
        jvm = sc._gateway.jvm
        return sc._jsc.sc().statusStore().stageList(jvm.java.util.ArrayList(), False, False, sc._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())

    before = written()
    assert M.ablation_in_turn(tree, g, heavy, 4).count() == 6
    assert written() - before < g.directed


@pytest.mark.parametrize("direction", ["top_down", "auto"])
def test_large_levels_with_few_new_vertices_are_looked_up(spark, direction):
    """Levels beyond ``driver_rows`` are words on the driver; a small one after them gives its ids back."""
    edges = dense() + [(7, 3000), (3000, 3001), (3001, 3002), (3001, 3003)]
    g = graph_of(spark, edges)
    want = sorted(map(tuple, search(g).tree.collect()))
    for found in (search(g, direction=direction, driver_rows=0), search(g, direction=direction, driver_rows=0, index_literals=40), heavy_search(g, lb=8, direction=direction, driver_rows=0)):
        assert sorted(map(tuple, found.tree.collect())) == want


def test_words_give_their_ids():
    ids = np.array([0, 63, 64, 700, 4095])
    words = WordSet(4095, WordSet(4095, ids[:2]), ids[2:])
    assert words.ids().tolist() == ids.tolist() and words.holds(ids).all()
