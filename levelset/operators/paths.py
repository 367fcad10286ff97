"""Applications of the search: hops, paths, distances, centrality, trees, colours."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from levelset.checkpoints import cut
from levelset.operators.graph import Graph
from levelset.operators.search import search, search_many
from levelset.session import loop_settings


def k_hop(graph: Graph, root: int | None = None, k: int = 2) -> DataFrame:
    """vertex, level of everything within ``k`` edges of the root."""
    return search(graph, root, max_level=k).tree.select("vertex", "level")


def _grow(graph: Graph, front: DataFrame, seen: DataFrame, level: int) -> DataFrame:
    near = graph.adjacency.join(front.select(F.col("vertex").alias("src")), "src").select(F.explode("nbrs").alias("vertex"), F.col("src").alias("parent"))
    fresh = near.groupBy("vertex").agg(F.min("parent").alias("parent")).join(seen.select("vertex"), "vertex", "left_anti")
    return cut(fresh.select("vertex", F.lit(level).alias("level"), "parent"))


def shortest_path(graph: Graph, s: int, t: int, max_levels: int = 10_000) -> DataFrame:
    """step, vertex along a shortest path from ``s`` to ``t``; empty when there is none.

    Two frontiers grow in turn, the smaller one first, until they meet; the path is walked back
    through parents, a bounded number of one-row look-ups.
    """
    spark = graph.spark
    one = lambda v: cut(spark.range(v, v + 1).select(F.col("id").alias("vertex"), F.lit(0).alias("level"), F.col("id").alias("parent")))
    with loop_settings(spark):
        sides = {k: {"front": one(v), "level": 0, "size": 1} for k, v in (("s", s), ("t", t))}
        for x in sides.values():
            x["seen"] = x["front"]
        meeting = [(s, 0)] if s == t else []
        for _ in range(max_levels):
            if meeting or not (sides["s"]["size"] and sides["t"]["size"]):
                break
            k = "s" if sides["s"]["size"] <= sides["t"]["size"] else "t"
            x, y = sides[k], sides["t" if k == "s" else "s"]
            x["level"] += 1
            x["front"] = _grow(graph, x["front"], x["seen"], x["level"])
            x["seen"] = x["seen"].unionByName(x["front"])
            x["size"] = x["front"].count()
            both = x["front"].join(y["seen"].select("vertex", F.col("level").alias("other")), "vertex")
            meeting = [(r["vertex"], r["other"]) for r in both.orderBy("other", "vertex").limit(1).select("vertex", "other").collect()]
        if not meeting:
            return spark.createDataFrame([], "step int, vertex bigint")

        def walk(seen, v):
            out = [v]
            while True:
                parent = seen.where(F.col("vertex") == v).select("parent").first()[0]
                if parent == v:
                    return out
                out.append(v := parent)

        middle = meeting[0][0]
        path = walk(sides["s"]["seen"], middle)[::-1] + walk(sides["t"]["seen"], middle)[1:]
    return spark.createDataFrame(list(enumerate(path)), "step int, vertex bigint")


def heuristic_path(graph: Graph, s: int, t: int, landmarks: list[int]) -> DataFrame:
    """distance, expanded: the distance from ``s`` to ``t``, and vertices expanded under landmark bounds.

    Distances from the landmarks bound what is left of a path from below; a vertex whose level and
    bound exceed the best known length (through a landmark) is never expanded.
    """
    spark = graph.spark
    with loop_settings(spark):
        far = cut(search_many(graph, landmarks).select("root", "vertex", "level"))
        ends = far.where(F.col("vertex").isin(s, t)).groupBy("root").agg(F.max(F.when(F.col("vertex") == s, F.col("level"))).alias("ds"), F.max(F.when(F.col("vertex") == t, F.col("level"))).alias("dt"))
        best = ends.agg(F.min(F.col("ds") + F.col("dt")).alias("b")).first()["b"]
        bound = cut(far.join(F.broadcast(ends), "root").groupBy("vertex").agg(F.coalesce(F.max(F.abs(F.col("level") - F.col("dt"))), F.lit(0)).alias("bound")))
        front = cut(spark.range(s, s + 1).select(F.col("id").alias("vertex"), F.lit(0).alias("level"), F.col("id").alias("parent")))
        seen, level, expanded = front, 0, 0
        while True:
            if s == t or not front.where(F.col("vertex") == t).isEmpty():
                return spark.createDataFrame([(level, expanded)], "distance int, expanded bigint")
            n = front.count()
            if not n:
                return spark.createDataFrame([(None, expanded)], "distance int, expanded bigint")
            expanded += n
            level += 1
            fresh = _grow(graph, front, seen, level)
            if best is not None:
                fresh = cut(fresh.join(bound, "vertex", "left").where(F.lit(level) + F.coalesce("bound", F.lit(0)) <= best).select("vertex", "level", "parent"))
            front, seen = fresh, seen.unionByName(fresh)


def distance_histogram(graph: Graph, roots: list[int]) -> DataFrame:
    """root, level, vertices (U4)."""
    return search_many(graph, roots).groupBy("root", "level").agg(F.count("*").alias("vertices"))


def distance_stats(graph: Graph, roots: list[int], share: float = 0.9) -> DataFrame:
    """root, reached, eccentricity, mean distance, and the smallest level that holds ``share`` of what is reached."""
    h = distance_histogram(graph, roots)
    w = Window.partitionBy("root").orderBy("level")
    h = h.withColumn("upto", F.sum("vertices").over(w)).withColumn("all", F.sum("vertices").over(Window.partitionBy("root")))
    return h.groupBy("root").agg(F.max("all").alias("reached"), F.max("level").alias("eccentricity"), F.round(F.sum(F.col("level") * F.col("vertices")) / F.max("all"), 6).alias("mean_distance"), F.min(F.when(F.col("upto") >= share * F.col("all"), F.col("level"))).alias("effective_diameter"))


def closeness(graph: Graph, roots: list[int]) -> DataFrame:
    """root, reached, closeness: others reached over the sum of distances."""
    t = search_many(graph, roots).groupBy("root").agg(F.count("*").alias("reached"), F.sum("level").alias("total"))
    return t.select("root", "reached", F.round(F.try_divide((F.col("reached") - 1).cast("double"), "total"), 6).alias("closeness"))


def degree_centrality(graph: Graph) -> DataFrame:
    return graph.degrees.select(F.col("src").alias("vertex"), F.round(F.col("degree") / F.lit(max(1, graph.n - 1)), 9).alias("centrality"))


def betweenness(graph: Graph, roots: list[int]) -> DataFrame:
    """vertex, betweenness summed over shortest paths from the sampled roots.

    Path counts go forward and dependencies backward, one level at a time over all roots at once.
    """
    spark = graph.spark
    with loop_settings(spark):
        tree = cut(search_many(graph, roots).select("root", "vertex", "level"))
        depth = tree.agg(F.max("level")).first()[0]
        arcs = graph.edges.join(tree.select("root", F.col("vertex").alias("src"), F.col("level").alias("ls")), "src")
        arcs = cut(arcs.join(tree.select("root", F.col("vertex").alias("dst"), F.col("level").alias("ld")), ["root", "dst"]).where("ld = ls + 1").select("root", "src", "dst", "ls"))
        paths = [cut(tree.where("level = 0").select("root", "vertex", F.lit(1.0).alias("paths")))]
        for d in range(depth):
            step = arcs.where(F.col("ls") == d).join(paths[-1].select("root", F.col("vertex").alias("src"), "paths"), ["root", "src"])
            paths.append(cut(step.groupBy("root", F.col("dst").alias("vertex")).agg(F.sum("paths").alias("paths"))))
        load = cut(paths[depth].select("root", "vertex", F.lit(0.0).alias("load")))
        total = load
        for d in range(depth - 1, -1, -1):
            below = paths[d + 1].join(load, ["root", "vertex"]).select("root", F.col("vertex").alias("dst"), ((1 + F.col("load")) / F.col("paths")).alias("share"))
            step = arcs.where(F.col("ls") == d).join(below, ["root", "dst"]).groupBy("root", F.col("src").alias("vertex")).agg(F.sum("share").alias("share"))
            load = cut(paths[d].join(step, ["root", "vertex"], "left").select("root", "vertex", (F.coalesce("share", F.lit(0.0)) * F.col("paths")).alias("load")))
            total = total.unionByName(load)
        return total.where("vertex <> root").groupBy("vertex").agg(F.round(F.sum("load"), 6).alias("betweenness"))


def tree_rollup(tree: DataFrame) -> DataFrame:
    """vertex, level, subtree (vertices below and itself): sizes added up from the deepest level."""
    with loop_settings(tree.sparkSession):
        depth = tree.agg(F.max("level")).first()[0]
        done = None
        below = None
        for d in range(depth, -1, -1):
            here = tree.where(F.col("level") == d)
            if below is not None:
                sums = below.groupBy(F.col("parent").alias("vertex")).agg(F.sum("subtree").alias("s"))
                here = here.join(sums, "vertex", "left").select("vertex", "level", "parent", (1 + F.coalesce("s", F.lit(0))).alias("subtree"))
            else:
                here = here.select("vertex", "level", "parent", F.lit(1).cast("long").alias("subtree"))
            below = cut(here)
            done = below if done is None else done.unionByName(below)
    return done.select("vertex", "level", "subtree")


def two_color(tree: DataFrame, graph: Graph) -> DataFrame:
    """color, vertices and the number of edges within a color (0 everywhere: the component is bipartite)."""
    c = tree.select("vertex", F.pmod("level", F.lit(2)).alias("color"))
    e = graph.edges.where("src < dst").join(c.withColumnRenamed("vertex", "src").withColumnRenamed("color", "cs"), "src").join(c.withColumnRenamed("vertex", "dst").withColumnRenamed("color", "cd"), "dst")
    bad = e.where("cs = cd").groupBy(F.col("cs").alias("color")).agg(F.count("*").alias("odd_edges"))
    sizes = c.groupBy("color").agg(F.count("*").alias("vertices"))
    return sizes.join(bad, "color", "left").select("color", "vertices", F.coalesce("odd_edges", F.lit(0)).alias("odd_edges"))


def degree_histogram(graph: Graph) -> DataFrame:
    return graph.degrees.groupBy("degree").agg(F.count("*").alias("vertices"))


def degree_stats(graph: Graph) -> DataFrame:
    """vertices, edges, mean, exact quantiles and the largest degree."""
    q = lambda p: F.percentile("degree", F.lit(p))
    return graph.degrees.agg(F.count("*").alias("vertices"), (F.sum("degree") / 2).cast("long").alias("edges"), F.round(F.avg("degree"), 6).alias("mean_degree"), q(0.5).alias("median_degree"), q(0.99).alias("p99_degree"), F.max("degree").alias("max_degree"))
