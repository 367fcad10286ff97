"""Applications and streams on graphs small enough to check by hand."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from levelset.operators import paths as P
from levelset.operators.components import connected_components, heavy_keys
from levelset.operators.dictionary import vertex_dictionary
from levelset.operators.graph import build_graph
from levelset.operators.search import search
from levelset.streaming import edges as E


def pairs_of(spark, pairs):
    return spark.createDataFrame(pairs, "a bigint, b bigint")


@pytest.mark.parametrize("method", ["hook", "label_min", "star"])
def test_components(spark, method):
    edges = [(1, 2), (2, 3), (9, 8), (5, 5), (7, 8), (20, 21), (21, 22), (22, 23), (23, 20)]
    got = {r["vertex"]: r["component"] for r in connected_components(pairs_of(spark, edges), method).collect()}
    want = {1: 1, 2: 1, 3: 1, 9: 7, 8: 7, 7: 7, 20: 20, 21: 20, 22: 20, 23: 20}
    assert {k: v for k, v in got.items() if k != 5} == want


def test_components_of_a_long_path(spark):
    got = connected_components(pairs_of(spark, [(k, k + 1) for k in range(200)]))
    assert got.where("component <> 0").isEmpty() and got.count() == 201


@pytest.mark.parametrize("method", ["hook", "label_min", "star"])
def test_components_of_hubs(spark, method):
    """Hubs beyond the heavy floor, a path between them, and an edge elsewhere."""
    edges = [(0, k) for k in range(10, 400)] + [(500, k) for k in range(600, 900)] + [(399, 1000), (1000, 600), (2000, 2001)]
    assert heavy_keys(pairs_of(spark, edges), "a", len(edges)).count() == 2
    got = {r["vertex"]: r["component"] for r in connected_components(pairs_of(spark, edges), method).collect()}
    assert got == {v: 2000 if v >= 2000 else 0 for e in edges for v in e}


def test_paths(spark):
    g = build_graph(pairs_of(spark, [(0, 1), (1, 2), (2, 3), (0, 4), (4, 3), (7, 8)]))
    steps = [r["vertex"] for r in P.shortest_path(g, 0, 3).orderBy("step").collect()]
    assert steps == [0, 4, 3]
    assert P.shortest_path(g, 0, 8).count() == 0 and P.shortest_path(g, 2, 2).count() == 1
    assert P.heuristic_path(g, 0, 3, [1]).first()["distance"] == 2


def test_tree_and_centrality(spark):
    g = build_graph(pairs_of(spark, [(0, 1), (1, 2), (1, 3)]))
    tree = search(g, 0).tree
    assert {r["vertex"]: r["subtree"] for r in P.tree_rollup(tree).collect()} == {0: 4, 1: 3, 2: 1, 3: 1}
    assert {r["vertex"]: r["betweenness"] for r in P.betweenness(g, [0, 1, 2, 3]).collect() if r["betweenness"]} == {1: 6.0}
    assert {r["color"]: r["odd_edges"] for r in P.two_color(tree, g).collect()} == {0: 0, 1: 0}
    triangle = build_graph(pairs_of(spark, [(0, 1), (1, 2), (2, 0)]))
    assert P.two_color(search(triangle, 0).tree, triangle).agg(F.sum("odd_edges")).first()[0] == 1


def test_dictionary_is_dense_and_ordered(spark):
    words = spark.createDataFrame([(w,) for w in ["b", "a", "c", "a", None]], "w string")
    assert [tuple(r) for r in vertex_dictionary(words, "w").orderBy("id").collect()] == [("a", 0), ("b", 1), ("c", 2)]


EVENTS = [
    (0, "2024-01-01 00:00:00", 1, "view", 1.0, '{"k": 1}'),
    (1, "2024-01-01 00:10:00", 1, "click", 1.0, '{"k": 2}'),
    (2, "2024-01-01 02:00:00", 2, "view", 1.0, '{"k": 1}'),
    (3, "2024-01-02 00:00:00", 1, "view", 1.0, '{"k": 1}'),
]


def write_events(spark, path, rows):
    made = [(i, dt.datetime.fromisoformat(t), u, kind, v, p) for i, t, u, kind, v, p in rows]
    spark.createDataFrame(made, "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string").coalesce(1).write.mode("append").parquet(path)


def test_stream_equals_batch_and_drops_late_rows(spark, tmp_path):
    path = str(tmp_path / "events")
    write_events(spark, path, EVENTS)
    stream = E.windowed_degree(E.user_edges(E.event_stream(spark, path)), "tumbling", "1 hour")
    E.stream_table(stream, "tumbling_now", "complete")
    batch = E.windowed_degree(E.user_edges(spark.read.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))))
    assert sorted(map(tuple, spark.table("tumbling_now").collect())) == sorted(map(tuple, batch.collect()))


def test_repeats_within_the_watermark_go(spark, tmp_path):
    path = str(tmp_path / "again")
    write_events(spark, path, EVENTS + [(9, "2024-01-01 00:00:30", 1, "view", 1.0, '{"k": 1}')])
    got = E.stream_table(E.distinct_edges(E.event_stream(spark, path)).select("a", "b"), "distinct_now")
    assert got.groupBy("a", "b").count().where("a = 13 and b = 14").first()["count"] == 1


def test_online_degree_state(spark, tmp_path):
    path = str(tmp_path / "degrees")
    write_events(spark, path, EVENTS)
    got = E.stream_table(E.degree_state(E.user_edges(E.event_stream(spark, path))), "degrees_now", "update")
    assert {(r["vertex"], r["degree"]) for r in got.collect()} == {(13, 3), (21, 1)}


def test_view_then_click(spark, tmp_path):
    path = str(tmp_path / "join")
    write_events(spark, path, EVENTS)
    s = lambda: E.event_stream(spark, path)
    got = E.stream_table(E.view_then_click(s(), s()).select("view_id", "click_id"), "joined_now")
    assert [tuple(r) for r in got.collect()] == [(0, 1)]


def test_incremental_levels_and_components(spark):
    edges = [(0, 1), (1, 2), (2, 3), (3, 4), (0, 3), (8, 9)]
    levels, monitor = E.IncrementalLevels(spark, 0), E.ComponentMonitor(spark)
    for k in range(0, len(edges), 2):
        levels.apply(pairs_of(spark, edges[k : k + 2])), monitor.apply(pairs_of(spark, edges[k : k + 2]))
        seen = edges[: k + 2]
        from levelset.operators.search import sequential_tree

        assert {r["vertex"]: r["level"] for r in levels.levels.collect()} == {v: lv for v, (lv, _) in sequential_tree(seen, 0).items()}
    assert {r["vertex"]: r["component"] for r in monitor.labels.collect()} == {0: 0, 1: 0, 2: 0, 3: 0, 4: 0, 8: 8, 9: 8}
