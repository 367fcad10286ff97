"""Searches on other representations: owner grid (M6, M7), bitmaps (M18), bit matrix."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.checkpoints import cut
from levelset.functions.ids import local_bits_for, word_bit, word_id
from levelset.operators.graph import Graph
from levelset.operators.search import Search, search
from levelset.session import loop_settings


def grid_edges(graph: Graph, rows: int, cols: int) -> DataFrame:
    """Edges with their block (rb of the source, cb of the destination) in a rows x cols grid."""
    rbits, cbits = local_bits_for(graph.max_id, rows), local_bits_for(graph.max_id, cols)
    return graph.edges.select("src", "dst", F.shiftright("src", rbits).cast("int").alias("rb"), F.shiftright("dst", cbits).cast("int").alias("cb"))


def grid_search(graph: Graph, root: int | None = None, rows: int = 2, cols: int = 4, suppress: bool = True) -> Search:
    """The two-dimensional baseline, top-down: frontier copied along its block row, candidates folded per destination.

    With ``suppress`` a block sends a destination once (its smallest candidate) instead of once per edge.
    """
    with loop_settings(graph.spark):
        blocks = cut(grid_edges(graph, rows, cols).repartition(graph.partitions, "rb", "cb", "src"))
    rbits = local_bits_for(graph.max_id, rows)

    def step(frontier, visited, level, direction):
        copies = frontier.select(F.col("vertex").alias("src"), F.shiftright("vertex", rbits).cast("int").alias("rb"), F.explode(F.sequence(F.lit(0), F.lit(cols - 1))).alias("cb"))
        found = blocks.join(copies, ["rb", "cb", "src"])
        if suppress:
            found = found.groupBy("rb", "cb", "dst").agg(F.min("src").alias("src"))
        return found.select(F.col("dst").alias("vertex"), F.col("src").alias("parent"))

    return search(graph, root, step=step, direction="top_down")


def words(vertices: DataFrame, column: str = "vertex") -> DataFrame:
    """A vertex set as 64-bit words: word_id, bits."""
    return vertices.groupBy(word_id(F.col(column)).alias("word_id")).agg(F.bit_or(word_bit(F.col(column))).alias("bits"))


def unpacked(sets: DataFrame) -> DataFrame:
    """word_id, bits to vertex."""
    bit = F.explode(F.sequence(F.lit(0), F.lit(63)))
    each = sets.select("word_id", "bits", bit.alias("k"))
    return each.where(F.shiftrightunsigned("bits", 0).bitwiseAND(F.expr("shiftleft(1L, k)")) != 0).select((F.col("word_id") * 64 + F.col("k")).alias("vertex"))


def _tree_of(graph: Graph, levels: DataFrame, root: int) -> DataFrame:
    """Parents for known levels: the smallest neighbour one level up."""
    up = levels.select(F.col("vertex").alias("dst"), F.col("level").alias("up"))
    near = graph.edges.join(up, "dst").select(F.col("src").alias("vertex"), "dst", "up")
    parents = near.join(levels, "vertex").where("up = level - 1").groupBy("vertex", "level").agg(F.min("dst").alias("parent"))
    return levels.where("level = 0").select("vertex", "level", F.col("vertex").alias("parent")).unionByName(parents.select("vertex", "level", "parent"))


def _word_search(graph: Graph, root: int, reach) -> DataFrame:
    """Levels by words: ``reach(frontier words)`` gives words of neighbours; visited words are taken out by bits."""
    spark = graph.spark
    with loop_settings(spark):
        front = cut(words(spark.range(root, root + 1).select(F.col("id").alias("vertex"))))
        seen, level = front, 0
        levels = unpacked(front).select("vertex", F.lit(0).alias("level"))
        while not front.isEmpty():
            level += 1
            known = seen.groupBy("word_id").agg(F.bit_or("bits").alias("known"))
            fresh = reach(front).join(known, "word_id", "left").select("word_id", F.col("bits").bitwiseAND(F.bitwise_not(F.coalesce("known", F.lit(0).cast("long")))).alias("bits")).where("bits <> 0")
            front = cut(fresh)
            seen = seen.unionByName(front)
            levels = levels.unionByName(unpacked(front).select("vertex", F.lit(level).alias("level")))
        return _tree_of(graph, cut(levels), root)


def bitmap_search(graph: Graph, root: int | None = None) -> DataFrame:
    """Frontier and visited as words; neighbours come from the adjacency of the words' vertices."""
    root = graph.default_root() if root is None else root

    def reach(front):
        near = graph.adjacency.join(unpacked(front).select(F.col("vertex").alias("src")), "src").select(F.explode("nbrs").alias("vertex"))
        return words(near)

    return _word_search(graph, root, reach)


def bit_blocks(graph: Graph) -> DataFrame:
    """The adjacency as 64 x 64 bit blocks: row_block, col_block, rows (64 words; bit j of row i: i is a neighbour of j)."""
    cells = graph.edges.groupBy(F.shiftright("src", 6).alias("row_block"), F.shiftright("dst", 6).alias("col_block"), F.col("src").bitwiseAND(F.lit(63)).alias("i")).agg(F.bit_or(word_bit(F.col("dst"))).alias("w"))
    packed = cells.groupBy("row_block", "col_block").agg(F.map_from_entries(F.collect_list(F.struct("i", "w"))).alias("m"))
    rows = F.transform(F.sequence(F.lit(0).cast("long"), F.lit(63).cast("long")), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0).cast("long")))
    return packed.select("row_block", "col_block", rows.alias("rows"))


def bit_matrix_search(graph: Graph, root: int | None = None) -> DataFrame:
    """A Boolean matrix-vector product per level on packed blocks."""
    root = graph.default_root() if root is None else root
    with loop_settings(graph.spark):
        blocks = cut(bit_blocks(graph))

    def reach(front):
        hit = F.expr("aggregate(sequence(0, 63), 0L, (s, i) -> s | if((rows[i] & bits) <> 0, shiftleft(1L, i), 0L))")
        product = blocks.join(front.select(F.col("word_id").alias("col_block"), "bits"), "col_block").select(F.col("row_block").alias("word_id"), hit.alias("bits"))
        return product.groupBy("word_id").agg(F.bit_or("bits").alias("bits"))

    return _word_search(graph, root, reach)
