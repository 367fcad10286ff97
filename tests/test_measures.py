"""Measures, codec and the behaviour that the experiments report, as inequalities on counts."""

import random

import pytest
from pyspark.sql import functions as F

from levelset.operators import measures as M
from levelset.operators import wire as X
from levelset.operators.graph import build_graph
from levelset.operators.heavy import heavy_set
from levelset.operators.search import search
from levelset.sources.graphs import pairs
from levelset.sources.rmat import rmat_pairs, thresholds


@pytest.fixture(scope="module")
def rmat(spark):
    g = build_graph(rmat_pairs(spark, 10, draw="xxhash64"))
    return g, search(g).tree


def test_thresholds_of_the_quadrants():
    assert thresholds() == (2448131359, 3264175145, 4080218931)


def test_direction_choice_prunes_low_diameter_graphs(rmat):
    g, tree = rmat
    assert M.pruning_summary(tree, g).first()["factor"] > 4


def test_direction_choice_does_not_prune_chains(spark, sf):
    g = build_graph(pairs(spark, sf, "order_chain"))
    s = M.pruning_summary(search(g, direction="top_down").tree, g).first()
    assert s["optimized"] >= s["reached"] - 1


def test_message_identities(rmat):
    g, tree = rmat
    p = {r["level"]: r for r in M.level_profile(tree, g).collect()}
    counts = {(r["level"], r["kind"]): r["messages"] for r in M.message_counts(tree, g, 4).collect()}
    for level, row in p.items():
        if row["direction"] == "down":
            assert counts.get((level, "forward"), 0) == row["frontier_edges"]
        else:
            assert counts.get((level, "probe"), 0) == row["probes"]
            assert counts.get((level, "response"), 0) == p[level + 1]["frontier_vertices"] if level + 1 in p else True


def test_combining_and_heavy_vertices_save_messages(rmat):
    g, tree = rmat
    c = M.combined_messages(tree, g, 4).agg(F.sum("forward"), F.sum("combined")).first()
    assert c[1] < c[0]
    h = M.heavy_message_counts(tree, g, heavy_set(g, 32), 4).agg(F.sum("plain"), F.sum("with_heavy")).first()
    assert h[1] < h[0]


def test_balance_gains_from_the_heavy_set(rmat):
    g, _ = rmat
    worst = [M.balance_summary(M.heavy_balance(g, heavy_set(g, lb), 8)).first()["max_over_mean"] for lb in (0, 64)]
    assert worst[1] <= worst[0]


def test_packets_and_bytes(rmat):
    g, tree = rmat
    msgs, bits = M.forward_messages(tree, g, 4), g.local_bits(4)
    total = lambda size, codec="delta": X.bytes_per_edge(msgs, bits, size, codec).agg(F.sum("packets"), F.sum("bytes"), F.sum("edges")).first()
    small, large, raw = total(64), total(4096), total(512, "raw")
    assert small[0] > large[0] and small[1] > large[1]
    assert 4 * large[2] + 8 * large[0] <= large[1] <= 8 * large[2] + 8 * large[0]
    assert raw[1] == 6 * raw[2] + 8 * raw[0]
    busy = X.bytes_per_edge(msgs, bits).orderBy(F.col("edges").desc()).first()
    assert 4 <= busy["bytes_per_edge"] < 6


@pytest.mark.parametrize("packet_bytes", [24, 64, 512])
def test_codec_round_trip(packet_bytes):
    r = random.Random(packet_bytes)
    cases = [[], [(0, 0)], [(0, 1), (127, 2), (255, 3)], [(5, 0), (133, 1), (132, 2)], [((1 << 24) - 1, (1 << 24) - 1)]]
    cases.append(sorted((r.randrange(1 << 12), r.randrange(1 << 24)) for _ in range(500)))
    import numpy as np

    for case in cases:
        d, s = np.array([x for x, _ in case], np.int64), np.array([y for _, y in case], np.int64)
        packed = X.encode(d, s, 3, packet_bytes)
        assert [p for x in packed for p in X.decode(x)] == case
        assert all(len(p) <= packet_bytes and int.from_bytes(p[:2], "little") == 3 for p in packed)


def test_layout_costs(rmat):
    g, tree = rmat
    rows = {(r["level"], r["layout"]): r["entries_read"] for r in M.layout_cost(tree, g).collect()}
    assert rows[(0, "coarse_index")] < rows[(0, "skip_list")] < rows[(0, "edge_list")]


def test_rates_of_no_time_are_null(spark):
    df = spark.createDataFrame([(10, 2.0), (10, 0.0), (0, 1.0)], "e bigint, s double").select(M.teps(F.col("e"), F.col("s")).alias("teps"))
    assert [r["teps"] for r in df.collect()] == [5.0, None, None]
    assert M.teps_summary(spark.createDataFrame([(1.0,), (4.0,)], "teps double")).first()["harmonic_mean"] == 1.6


def test_the_bulk_exchange_scans_twice(rmat):
    g, tree = rmat
    assert M.bulk_counts(tree, g).where("bulk_scans <> 2 * pipelined_scans").isEmpty()
    demand = {r["mode"]: r["resident_bytes"] for r in M.buffer_demand(tree, g).collect()}
    assert demand["bulk"] > demand["pipelined"]
