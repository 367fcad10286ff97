"""Heavy vertices: selection, edge placement, the four edge classes, and the balanced search."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from levelset.checkpoints import cut, stored
from levelset.config import SearchConfig
from levelset.functions.ids import in_words, owner, word_bit, word_id
from levelset.operators.graph import Graph
from levelset.operators.search import Search, WordSteps, _claim, as_rows, search, search_by_words, up_by_joins
from levelset.session import loop_settings

#: The index shares 24 bits with the light mark.
MAX_LB = (1 << 24) - 2


def heavy_set(graph: Graph, lb: int, method: str = "histogram") -> DataFrame:
    """vertex, degree, heavy_index of the ``lb`` vertices of highest degree, ties by smallest id.

    ``histogram`` finds the cut-off degree from counts per degree, so only vertices at or above it are
    ever ordered; ``topk`` keeps the best of each partition; ``threshold`` takes all of at least degree ``lb``.
    """
    if not 0 <= lb <= MAX_LB:
        raise ValueError(f"lb must lie in 0..{MAX_LB}")
    degrees = graph.degrees.select(F.col("src").alias("vertex"), "degree")
    order = [F.col("degree").desc(), F.col("vertex")]
    if method == "histogram":
        counts = degrees.groupBy("degree").agg(F.count("*").alias("n"))
        above = F.sum("n").over(Window.orderBy(F.col("degree").desc()).rowsBetween(Window.unboundedPreceding, -1))  # a row per distinct degree
        cutoff = counts.select("degree", F.coalesce(above, F.lit(0)).alias("above")).where(F.col("above") < lb).agg(F.min("degree").alias("cut"))
        chosen = degrees.join(F.broadcast(cutoff), F.col("degree") >= F.col("cut")).select("vertex", "degree").orderBy(*order).limit(lb)
    elif method == "topk":
        chosen = degrees.orderBy(*order).limit(lb)
    elif method == "threshold":
        chosen = degrees.where(F.col("degree") >= lb)
    else:
        raise ValueError(f"unknown method {method!r}")
    return chosen.select("vertex", "degree", (F.row_number().over(Window.orderBy(*order)) - 1).alias("heavy_index"))


def tagged_edges(graph: Graph, heavy: DataFrame) -> DataFrame:
    """src, dst with src_heavy and dst_heavy (the heavy index, null for light ends). The heavy set has at most lb rows."""
    h = F.broadcast(heavy.select("vertex", "heavy_index"))
    e = graph.edges.join(h.select(F.col("vertex").alias("src"), F.col("heavy_index").alias("src_heavy")), "src", "left")
    return e.join(h.select(F.col("vertex").alias("dst"), F.col("heavy_index").alias("dst_heavy")), "dst", "left").select("src", "dst", "src_heavy", "dst_heavy")


def placed_edges(graph: Graph, heavy: DataFrame, m: int, scheme: str = "block") -> DataFrame:
    """Tagged edges with the node that stores them: an edge with a heavy source lies with its other end."""
    bits = graph.local_bits(m)
    at = F.when(F.col("src_heavy").isNotNull(), owner(F.col("dst"), m, scheme, bits)).otherwise(owner(F.col("src"), m, scheme, bits))
    return tagged_edges(graph, heavy).withColumn("node", at)


class HeavySteps(WordSteps):
    """Steps over heavy and light vertices kept apart.

    A heavy vertex has no list: each of its edges lies with the other end, as an entry of ``hnbrs`` in that
    vertex's row. So heavy to light is read inside the light row and light to heavy where the light
    vertex lies; either way only one candidate per heavy vertex and task leaves the task, at most ``lb``. Heavy to heavy
    is a table of its own. Heavy sets are words that every task has whole; the candidates
    of a level are merged on the driver and OR-ed into them. Light to light takes the generic way.
    """

    def __init__(self, graph: Graph, config: SearchConfig, lb: int):
        super().__init__(graph, config)
        self.heavy = cut(heavy_set(graph, lb))
        ids = F.broadcast(self.heavy.select(F.col("vertex").alias("dst"), F.lit(True).alias("h")))  # lb rows
        of = self.heavy.select(F.col("vertex").alias("src"))
        each = graph.adjacency.join(F.broadcast(of), "src", "left_anti").select("src", "degree", F.explode("nbrs").alias("dst")).join(ids, "dst", "left")
        lists = each.groupBy("src").agg(F.first("degree").alias("degree"), F.array_sort(F.collect_list(F.when(F.col("h").isNull(), F.col("dst")))).alias("nbrs"), F.array_sort(F.collect_list(F.when(F.col("h"), F.col("dst")))).alias("hnbrs"))
        self.light = stored(lists, "light", graph.partitions, "src")
        both = graph.adjacency.join(F.broadcast(of), "src").select("src", F.explode("nbrs").alias("dst")).join(F.broadcast(self.heavy.select(F.col("vertex").alias("dst"))), "dst", "left_semi")
        self.among = cut(both.select("src", "dst"))
        known = self.heavy.orderBy("vertex").toArrow()
        self.ids, self.degree = known["vertex"].to_numpy(), known["degree"].to_numpy()

    def light_to_light(self) -> DataFrame:
        """Candidates between light ends: the only ones that an exchange carries one by one."""
        near = self.light.where(in_words(self.fronts, F.col("src"))).select(F.explode("nbrs").alias("vertex"), F.col("src").alias("parent"))
        return near.where(~in_words(self.seens, F.col("vertex")))

    def heavy_to_light(self) -> DataFrame:
        """(src, parent) of unvisited light vertices beside a heavy frontier vertex, found in their own rows."""
        near = self.light.where(~in_words(self.seens, F.col("src"))).select("src", F.explode("hnbrs").alias("h"))
        return near.where(in_words(self.fronts, F.col("h"))).groupBy("src").agg(F.min("h").alias("parent"))

    def to_heavy(self) -> DataFrame:
        """(vertex, parent): one candidate for each unvisited heavy vertex, from light and from heavy ends; at most lb rows."""
        light = self.light.where(in_words(self.fronts, F.col("src"))).select(F.explode("hnbrs").alias("vertex"), F.col("src").alias("parent"))
        every = light.unionByName(self.among.where(in_words(self.fronts, F.col("src"))).select(F.col("dst").alias("vertex"), F.col("src").alias("parent")))
        return every.where(~in_words(self.seens, F.col("vertex"))).groupBy("vertex").agg(F.min("parent").alias("parent"))

    @property
    def fronts(self):
        return self.front.column(self.spark)

    @property
    def seens(self):
        return self.seen.column(self.spark)

    def down(self) -> DataFrame:
        claims = _claim(self.light_to_light(), self.config.tie, self.config.combine).select(F.col("vertex").alias("src"), F.col("parent").alias("p"))
        rest = self.light.where(~in_words(self.seens, F.col("src"))).select("src", "degree")
        out = rest.join(claims.hint("shuffle_hash"), "src", "left")
        if self.front.holds(self.ids).any():
            out = out.join(self.heavy_to_light().hint("shuffle_hash"), "src", "left")
        else:
            out = out.withColumn("parent", F.lit(None).cast("long"))
        return out.select(F.col("src").alias("vertex"), F.least("p", "parent").alias("parent"), "degree").where("parent is not null")

    def up(self, wanted: Column | None = None) -> DataFrame:
        rest = self.light.where(~in_words(self.seens, F.col("src")))
        if wanted is not None:
            rest = rest.where(wanted)
        each = rest.select("src", "degree", F.posexplode(F.concat("hnbrs", "nbrs")).alias("at", "nbr")).where(in_words(self.fronts, F.col("nbr")))
        hit = each.groupBy("src").agg(F.min("nbr").alias("parent"), F.first("degree").alias("degree"), F.min(F.col("at") + 1).cast("long").alias("pos"))
        return hit.select(F.col("src").alias("vertex"), "parent", "degree", "pos")

    def aside(self, level: int) -> pa.Table | None:
        if self.seen.holds(self.ids).all():
            return None
        got = self.take(self.to_heavy())
        order = np.argsort(got["vertex"].to_numpy())
        vertex, parent = got["vertex"].to_numpy()[order], got["parent"].to_numpy()[order]
        return as_rows(vertex, level, parent, self.degree[np.searchsorted(self.ids, vertex)])


def heavy_search(graph: Graph, root: int | None = None, lb: int = 16, direction: str = "auto", **options) -> Search:
    """The balanced search: the ``lb`` heaviest vertices apart from the light ones (see ``HeavySteps``).

    Where ids are too large for words, heavy edges are a second table dealt by destination, which the heavy frontier
    meets by a broadcast of at most lb rows; light edges go the generic way.
    """
    config = SearchConfig(direction=direction, **options)
    with loop_settings(graph.spark):
        root = graph.default_root() if root is None else root
        if graph.max_id < config.bitmap_bits:
            return search_by_words(graph, root, config, HeavySteps(graph, config, lb))
        heavy = cut(heavy_set(graph, lb))
        ids = F.broadcast(heavy.select(F.col("vertex").alias("src")))
        by_dst = stored(graph.edges.join(ids, "src").select("src", F.col("dst").alias("vertex")), "heavy", graph.partitions, "vertex")
        light = stored(graph.adjacency.join(ids, "src", "left_anti").select("src", "nbrs"), "light", graph.partitions, "src")

    def step(frontier, visited, level, direction):
        front_heavy = F.broadcast(frontier.join(F.broadcast(heavy.select("vertex")), "vertex", "left_semi").select(F.col("vertex").alias("src")))
        local = by_dst.join(front_heavy, "src").groupBy("vertex").agg(F.min("src").alias("parent"))
        if direction == "up":
            return local.unionByName(up_by_joins(graph, frontier, visited, config))
        near = light.join(frontier.select(F.col("vertex").alias("src")), "src")
        return local.unionByName(near.select(F.explode("nbrs").alias("vertex"), F.col("src").alias("parent")))

    return search(graph, root, config, step=step)


def edge_classes(graph: Graph, heavy: DataFrame) -> DataFrame:
    """edge_class (heavy or light source to heavy or light destination), edges."""
    name = F.concat(F.when(F.col("src_heavy").isNull(), "light").otherwise("heavy"), F.lit("_"), F.when(F.col("dst_heavy").isNull(), "light").otherwise("heavy"))
    return tagged_edges(graph, heavy).groupBy(name.alias("edge_class")).agg(F.count("*").alias("edges"))


def synchronised(tree: DataFrame, heavy: DataFrame) -> DataFrame:
    """level, word_id, bits: the heavy frontier of each level as the words that nodes would OR together."""
    at = F.col("heavy_index").cast("long")
    return tree.join(F.broadcast(heavy), "vertex").groupBy("level", word_id(at).alias("word_id")).agg(F.bit_or(word_bit(at)).alias("bits"))
