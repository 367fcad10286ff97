"""Connected components of very large graphs.

``hook`` (default) keeps a parent per vertex and repeats three moves until
nothing changes: take the smallest grandparent among the neighbours, hang the
own parent below it, and point at the grandparent. Rounds grow with the
logarithm of the longest path, not with the path. ``label_min`` spreads the
smallest label along edges, one hop per round. ``star`` alternates the two
star contractions on the edge set itself. ``bfs_peel`` takes the heaviest vertex's component by a search first.

All four give (vertex, component) with the smallest vertex as the component.
Each round ends in a reliable checkpoint; nothing but counts and flags reach the driver.

A hub of many links, or a root that many vertices point at, is one key of a join.
Keys that hold more than a ten-thousandth of all rows are fewer than ten thousand,
so their values are broadcast and their rows never meet in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.checkpoints import cut


def _both(edges: DataFrame) -> DataFrame:
    a, b = edges.columns[:2]
    e = edges.select(F.col(a).alias("src"), F.col(b).alias("dst"))
    return e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


#: A key is heavy with more than this share of all rows (so the heavy ones are bounded), and more rows than the floor.
HEAVY_KEYS, HEAVY_FLOOR = 10_000, 100


def heavy_keys(rows: DataFrame, key: str, total: int) -> DataFrame | None:
    """Keys with more than a HEAVY_KEYS-th of the ``total`` rows, fewer than HEAVY_KEYS of them; None where there are none."""
    out = cut(rows.groupBy(key).agg(F.count("*").alias("_n")).where(F.col("_n") > max(HEAVY_FLOOR, total // HEAVY_KEYS)).select(key))
    return None if out.isEmpty() else out


def looked_up(rows: DataFrame, key: str, values: DataFrame, heavy: DataFrame | None) -> DataFrame:
    """``rows`` joined with ``values`` (one row a key); heavy keys by broadcast, the others by a shuffle."""
    if heavy is None:
        return rows.join(values, key)
    few = values.join(F.broadcast(heavy), key, "left_semi")
    return rows.join(F.broadcast(few), key).unionByName(rows.join(F.broadcast(heavy), key, "left_anti").join(values, key))


def _changed(df: DataFrame) -> bool:
    return not df.where("changed").isEmpty()


def _hook(edges: DataFrame, max_rounds: int) -> DataFrame:
    both = cut(_both(edges).where("src <> dst").distinct())
    state = cut(both.groupBy("src").agg(F.min("dst").alias("m")).select(F.col("src").alias("v"), F.least("src", "m").alias("f"), F.lit(True).alias("changed")))
    hubs, vertices = heavy_keys(both, "dst", both.count()), state.count()
    for _ in range(max_rounds):
        up = state.select(F.col("v").alias("f"), F.col("f").alias("g"))
        grand = cut(looked_up(state.select("v", "f"), "f", up, heavy_keys(state, "f", vertices)).select("v", "f", "g"))
        near = looked_up(both, "dst", grand.select(F.col("v").alias("dst"), F.col("g").alias("ng")), hubs).groupBy("src").agg(F.min("ng").alias("m"))
        merged = grand.join(near, grand["v"] == near["src"]).select("v", "f", F.least("g", "m").alias("t"))
        moves = merged.select(F.col("v").alias("x"), "t").unionByName(merged.select(F.col("f").alias("x"), "t")).groupBy("x").agg(F.min("t").alias("t"))
        state = cut(state.select("v", "f").join(moves, state["v"] == moves["x"]).select("v", F.least("f", "t").alias("f"), (F.col("t") < F.col("f")).alias("changed")))
        if not _changed(state):
            return state.select(F.col("v").alias("vertex"), F.col("f").alias("component"))
    raise RuntimeError(f"no fixpoint in {max_rounds} rounds")


def _label_min(edges: DataFrame, max_rounds: int) -> DataFrame:
    both = cut(_both(edges).where("src <> dst").distinct())
    state = cut(both.select(F.col("src").alias("v")).distinct().select("v", F.col("v").alias("f"), F.lit(True).alias("changed")))
    hubs = heavy_keys(both, "dst", both.count())
    for _ in range(max_rounds):
        near = looked_up(both, "dst", state.select(F.col("v").alias("dst"), "f"), hubs).groupBy("src").agg(F.min("f").alias("m"))
        state = cut(state.join(near, state["v"] == near["src"]).select("v", F.least("f", "m").alias("f"), (F.col("m") < F.col("f")).alias("changed")))
        if not _changed(state):
            return state.select(F.col("v").alias("vertex"), F.col("f").alias("component"))
    raise RuntimeError(f"no fixpoint in {max_rounds} rounds")


def _star(edges: DataFrame, max_rounds: int) -> DataFrame:
    links = cut(_both(edges).where("src > dst").distinct())
    everyone = cut(_both(edges).select(F.col("src").alias("vertex")).distinct())
    for _ in range(max_rounds):
        # Large star: larger neighbours move to the smallest of the closed neighbourhood.
        around = _both(links)
        hubs = heavy_keys(around, "src", 2 * links.count())
        low = around.groupBy("src").agg(F.least(F.min("dst"), F.first("src")).alias("m"))
        large = looked_up(around, "src", low, hubs).where("dst > src").select(F.col("dst").alias("src"), F.col("m").alias("dst")).where("src <> dst").distinct()
        large = cut(large)
        # Small star: smaller neighbours and the vertex itself move to the smallest neighbour.
        low = large.groupBy("src").agg(F.min("dst").alias("m"))
        small = looked_up(large, "src", low, heavy_keys(large, "src", large.count())).select(F.col("dst").alias("src"), F.col("m").alias("dst")).unionByName(low.select("src", F.col("m").alias("dst"))).where("src > dst").distinct()
        following = cut(small)
        if following.exceptAll(links).isEmpty() and links.exceptAll(following).isEmpty():
            labels = following.select(F.col("src").alias("vertex"), F.col("dst").alias("component"))
            return everyone.join(labels, "vertex", "left").select("vertex", F.coalesce("component", "vertex").alias("component"))
        links = following
    raise RuntimeError(f"no fixpoint in {max_rounds} rounds")


def _bfs_peel(edges: DataFrame, max_rounds: int) -> DataFrame:
    """The component of the heaviest vertex by one direction-optimized search, which pays where one component holds most; the rest by ``hook``."""
    from levelset.operators.graph import build_graph
    from levelset.operators.search import search

    a, b = edges.columns[:2]
    loops = edges.where(F.col(a) == F.col(b)).select(F.col(a).alias("vertex")).distinct()
    graph = build_graph(edges.where(F.col(a) != F.col(b)))
    if not graph.n:
        return loops.select("vertex", F.col("vertex").alias("component"))
    top = graph.degrees.orderBy(F.col("degree").desc(), "src").first()["src"]
    giant = cut(search(graph, top).tree.select("vertex"))
    low = giant.agg(F.min("vertex").alias("component"))
    rest = graph.edges.join(giant.select(F.col("vertex").alias("src")), "src", "left_anti").where("src < dst")
    found = giant.crossJoin(F.broadcast(low)).unionByName(_hook(rest, max_rounds))
    alone = loops.join(found.select("vertex"), "vertex", "left_anti")
    return found.unionByName(alone.select("vertex", F.col("vertex").alias("component")))


def connected_components(edges: DataFrame, method: str = "hook", max_rounds: int = 200) -> DataFrame:
    """(vertex, component) for the ends of ``edges`` (its first two columns; either orientation, repeats and loops allowed)."""
    rounds = {"hook": _hook, "label_min": _label_min, "star": _star, "bfs_peel": _bfs_peel}[method]
    return rounds(edges, max_rounds)
