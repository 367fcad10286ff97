"""Graph construction and layouts."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from levelset.checkpoints import ROW_GROUP, cut, stored
from levelset.functions.ids import local_bits_for
from levelset.schema import checked_pairs
from levelset.session import loop_settings

#: Neighbours that a row of the adjacency may hold; a longer list is cut into strands by ranges of neighbours.
LIST_LIMIT = 1 << 22


@dataclass
class Graph:
    """A graph laid out for searching, in stored tables.

    ``adjacency`` has rows (src, strand, offset, degree, nbrs), lists ascending, dealt and sorted by src. A list
    of at most the limit is one row (strand 0, offset 0); a longer one is several rows, whose
    ``offset`` says how many neighbours come before, and ``cut_lists`` is set.
    ``edges`` is the flat form, both orientations, distinct, without loops.
    """

    spark: SparkSession
    adjacency: DataFrame
    partitions: int
    n: int
    directed: int
    max_id: int
    raw_edges: int
    seconds: float
    cut_lists: bool = False
    extra: dict = field(default_factory=dict)

    @property
    def edges(self) -> DataFrame:
        return self.adjacency.select("src", F.explode("nbrs").alias("dst"))

    @property
    def degrees(self) -> DataFrame:
        """src, degree of every vertex; nothing else of the adjacency is read."""
        if not self.cut_lists:
            return self.adjacency.select("src", "degree")
        if "degrees" not in self.extra:
            self.extra["degrees"] = stored(self.adjacency.where("offset = 0").select("src", "degree"), "degrees", self.partitions, "src")
        return self.extra["degrees"]

    def edge_list(self) -> DataFrame:
        """The flat layout as a table of its own (src, dst), made when first asked for."""
        if "edge_list" not in self.extra:
            self.extra["edge_list"] = stored(self.edges, "edges", self.partitions, "src")
        return self.extra["edge_list"]

    def local_bits(self, m: int) -> int:
        return local_bits_for(self.max_id, m)

    def default_root(self) -> int:
        return self.adjacency.agg(F.min("src")).first()[0]

    def roots(self, n: int, seed: int = 42) -> list[int]:
        """``n`` vertices with an edge, by smallest md5 of seed and vertex."""
        digest = F.md5(F.concat(F.lit(f"{seed}:"), F.col("src").cast("string")).cast("binary"))
        return [r[0] for r in self.degrees.select("src").orderBy(digest, "src").limit(n).collect()]


def undirected(raw: DataFrame) -> DataFrame:
    """Distinct pairs a < b without loops."""
    p = checked_pairs(raw).where("a <> b")
    return p.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def both_ways(raw: DataFrame) -> DataFrame:
    """src, dst in both orientations, loops removed, repeats kept (the list aggregation removes them)."""
    p = checked_pairs(raw).where("a <> b")
    return p.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))).alias("e")).select("e.*")


def adjacency_lists(edges: DataFrame, *keys: str) -> DataFrame:
    """The keys (src unless given), size, nbrs (ascending, distinct): repeats fall out map-side, so the one shuffle carries distinct edges."""
    lists = edges.groupBy(*(keys or ("src",))).agg(F.array_sort(F.collect_set("dst")).alias("nbrs"))
    return lists.withColumn("size", F.size("nbrs").cast("long"))


def long_lists(edges: DataFrame, limit: int) -> tuple[DataFrame, int]:
    """(src, strands) of the vertices with more than ``limit`` edges (repeats counted), fewer than all edges / limit of them, and the largest id."""
    seen = Observation()
    counts = edges.groupBy("src").agg(F.count("*").alias("n")).observe(seen, F.max("src").alias("top"))
    hot = cut(counts.where(F.col("n") > limit).select("src", F.ceil(F.col("n") / limit).cast("int").alias("strands")))
    return hot, seen.get["top"] or 0


def split_lists(edges: DataFrame, limit: int) -> DataFrame:
    """Adjacency rows (src, strand, offset, degree, nbrs) in which a list beyond ``limit`` is cut into strands.

    Degrees are counted before any list is built, so a long list's edges are dealt over its strands from the
    start. A strand is a range of neighbours, hence the lists of a vertex still ascend from
    strand to strand; its length is bounded by the range of ids even where neighbours crowd.
    """
    hot, top = long_lists(edges, limit)
    few = F.broadcast(hot)  # at most 1 / limit of the edges
    short = adjacency_lists(edges.join(few, "src", "left_anti"))
    short = short.select("src", F.lit(0).alias("strand"), F.lit(0).cast("long").alias("offset"), F.col("size").alias("degree"), "nbrs")
    if hot.isEmpty():
        return short
    strand = F.floor(F.col("dst") * F.col("strands") / F.lit(top + 1)).cast("int")
    parts = cut(adjacency_lists(edges.join(few, "src").select("src", "dst", strand.alias("strand")), "src", "strand"))
    sizes = parts.select("src", "strand", "size")  # a row per strand
    before = Window.partitionBy("src").orderBy("strand").rowsBetween(Window.unboundedPreceding, -1)
    places = sizes.select("src", "strand", F.coalesce(F.sum("size").over(before), F.lit(0)).alias("offset"), F.sum("size").over(Window.partitionBy("src")).alias("degree"))
    return short.unionByName(parts.join(F.broadcast(places), ["src", "strand"]).select("src", "strand", "offset", "degree", "nbrs"))


def build_graph(raw: DataFrame, partitions: int | None = None, list_limit: int = LIST_LIMIT, row_group: int = ROW_GROUP) -> Graph:
    """The timed construction: raw pairs to an adjacency table in shared storage, dealt by src (by src and strand where lists were cut)."""
    spark = raw.sparkSession
    began = time.time()
    pairs = checked_pairs(raw)
    with loop_settings(spark):
        parts = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
        raw_edges = pairs.count()  # of Parquet, from its footers
        edges = both_ways(pairs)
        if 2 * raw_edges <= list_limit or long_lists(edges, list_limit)[0].isEmpty():
            lists = adjacency_lists(edges.repartition(parts, "src") if partitions else edges)
            rows, keys = lists.select("src", F.lit(0).alias("strand"), F.lit(0).cast("long").alias("offset"), F.col("size").alias("degree"), "nbrs"), ("src",)
        else:
            rows, keys = split_lists(edges, list_limit), ("src", "strand")
        adjacency = stored(rows, "adjacency", parts, *keys, row_group=row_group)
        first = F.col("offset") == 0
        got = adjacency.where(first).agg(F.count("*").alias("n"), F.coalesce(F.sum("degree"), F.lit(0)).alias("e"), F.coalesce(F.max("src"), F.lit(0)).alias("top")).first()
    return Graph(spark, adjacency, parts, got["n"], got["e"], got["top"], raw_edges, time.time() - began, len(keys) > 1)


def isolated(spark: SparkSession, scale: int, graph: Graph) -> DataFrame:
    """Vertices of a 2^scale id space without an edge."""
    return spark.range(1 << scale).select(F.col("id").alias("vertex")).join(graph.degrees.select(F.col("src").alias("vertex")), "vertex", "left_anti")
