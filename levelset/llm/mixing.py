"""Mixing sources to target weights with Efraimidis-Spirakis keys.

Each source's target is its weight's share of all words, capped at a number of
epochs of the source, the excess being shared again. Whole epochs are taken
first; the rest of a target is a weighted sample without replacement: documents
get exponential keys scaled by their quality weight and are taken in key order
until the word budget is met. The document on the budget's edge is taken when
more than half of it fits, so a source misses its target by half a document at
most.

No source is ever sorted in one task: keys are cut into enough key ranges for
the source's size, whole ranges are decided by their summed sizes, and only
inside a range are rows ordered.

Defined results. Null text or source: size 0, or the source that comes last.
Rows that repeat are mixed each; equal keys go by doc_id, then size. A source of
no words has target 0 and takes nothing. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from levelset.llm.common import cut, table

#: Production parameters of the mix.
SEED, WEIGHT_CYCLE, MAX_EPOCHS = 42, (1, 2, 3), 3
#: Rows that one key range of a source should hold.
RANGE_ROWS = 1_000
WORD = r"[^\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"


def n_words(text: Column) -> Column:
    """Words of a text (null: 0), counted without building an array of them."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


#: Words from which length no longer lowers a document's weight.
FULL_WORDS = 100


def quality_weight(text: Column, size: Column) -> Column:
    """A document's sampling weight, 0.05 to 1: the fourth power of the share of its characters that are no
    markup-like symbols, less in proportion where it has under FULL_WORDS words."""
    n = F.length(text)
    clean = F.coalesce(F.when(n > 0, F.length(F.translate(text, SYMBOLS, "")) / n), F.lit(1.0))
    return F.greatest(F.lit(0.05), clean * clean * clean * clean * F.least(F.lit(1.0), size / F.lit(float(FULL_WORDS))))


def sampling_key(doc_id: Column, weight: Column, seed: int = SEED) -> Column:
    """-ln(u) / weight with u in (0, 1) from a hash of seed and doc_id: small keys are taken first."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit(""))).cast("binary"))
    u = (F.conv(F.substring(digest, 1, 12), 16, 10).cast("double") + 0.5) / float(16**12)
    return -F.ln(u) / weight


def source_targets(sizes: DataFrame, cycle=WEIGHT_CYCLE, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """source, source_size, docs, target per source. ``sizes`` has source, source_size, docs.

    Weights repeat over the sources by code point, null last. Targets are the water level
    of the capped shares. With sources ordered by cap / weight, the level that is left when all
    before a source are at their caps rises up to the first source whose cap reaches it and
    falls after it, so the largest is the level that holds.
    """
    by_name = Window.orderBy(F.col("source").isNull(), F.col("source"))
    place = F.row_number().over(by_name) - 1
    weight = F.element_at(F.array(*[F.lit(w) for w in cycle]), (place % len(cycle)) + 1)
    capped = sizes.withColumn("weight", weight.cast("long")).withColumn("cap", F.col("source_size") * max_epochs)
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), F.col("source"))
    before, all_of = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    rest = F.sum("source_size").over(all_of) - F.coalesce(F.sum("cap").over(before), F.lit(0))
    load = F.sum("weight").over(all_of) - F.coalesce(F.sum("weight").over(before), F.lit(0))
    level = rest / load
    levels = capped.withColumn("level", level)
    best = F.max("level").over(all_of)
    return levels.select("source", "source_size", "docs", F.least(F.col("cap").cast("double"), F.coalesce(best, F.lit(0.0)) * F.col("weight")).alias("target"))


def _base(docs: DataFrame, weight: Column | None, seed: int) -> list[Column]:
    size = n_words(F.col("text"))
    weight = quality_weight(F.col("text"), size) if weight is None else weight
    return [size.alias("_size"), sampling_key(F.col("doc_id"), weight, seed).alias("_key")]


def _placed(docs: DataFrame, weight: Column | None, seed: int, cycle, max_epochs: int) -> DataFrame:
    """doc_id, source, _size, _key with the source's figures, its whole epochs and the words taken beyond them."""
    base = cut(docs.select("doc_id", "source", *_base(docs, weight, seed)))  # three passes over ids and sizes, one over the texts
    sizes = base.groupBy("source").agg(F.sum("_size").alias("source_size"), F.count("*").alias("docs"))
    targets = source_targets(sizes, cycle, max_epochs)
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    budget = F.round(F.col("target") - F.col("_epochs") * F.col("source_size")).cast("long")
    ranges = F.ceil(F.col("docs") / RANGE_ROWS).cast("long")
    targets = targets.withColumn("_epochs", epochs).withColumn("_budget", budget).withColumn("_ranges", ranges)
    # Aggregated per source; Spark broadcasts it only under its own threshold.
    rows = base.join(targets, base["source"].eqNullSafe(targets["source"])).drop(targets["source"])
    rows = rows.withColumn("_range", F.least(F.floor((1 - F.exp(-F.col("_key"))) * F.col("_ranges")).cast("long"), F.col("_ranges") - 1))
    sums = rows.groupBy("source", "_range").agg(F.sum("_size").alias("_in_range"))
    before = Window.partitionBy("source").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(F.col("source").alias("_s"), F.col("_range").alias("_r"), F.coalesce(F.sum("_in_range").over(before), F.lit(0)).alias("_offset"))
    rows = rows.join(offsets, rows["source"].eqNullSafe(offsets["_s"]) & (rows["_range"] == offsets["_r"])).drop("_s", "_r")
    inside = Window.partitionBy("source", "_range").orderBy("_key", "doc_id", "_size").rowsBetween(Window.unboundedPreceding, -1)
    start = F.col("_offset") + F.coalesce(F.sum("_size").over(inside), F.lit(0))
    extra = F.when(2 * (F.col("_budget") - start) > F.col("_size"), F.col("_size")).otherwise(F.lit(0))
    return rows.withColumn("_extra", extra)


def mix(docs: DataFrame, weight: Column | None = None, seed: int = SEED, cycle=WEIGHT_CYCLE, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """doc_id, size, source_size, target, taken, one row per row of ``docs``."""
    rows = _placed(docs, weight, seed, cycle, max_epochs)
    taken = (F.col("_epochs") * F.col("_size") + F.col("_extra")).cast("long")
    return rows.select("doc_id", F.col("_size").alias("size"), "source_size", "target", taken.alias("taken"))


def op9_mixing(spark, sf_dir):
    return mix(table(spark, sf_dir, "documents"))


#: Sources up to which their cutoffs are broadcast; beyond, they join by a shuffle.
BROADCAST_SOURCES = 100_000


def mixed_documents(docs: DataFrame, weight: Column | None = None, seed: int = SEED, cycle=WEIGHT_CYCLE, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """The mix itself: rows of ``docs`` that it takes, with size, source_size, target, taken and times (whole texts).

    The sample's edge in each source (its last key) is found on ids and sizes alone, so no text is
    dealt. Rows equal to the edge row in doc_id and size are taken with it. Columns of ``docs`` that
    are named like the figures give way to them.
    """
    columns = docs.columns
    rows = _placed(docs, weight, seed, cycle, max_epochs)
    last = F.max(F.when(F.col("_extra") > 0, F.struct("_key", "doc_id", "_size")))
    edges = cut(rows.groupBy(F.col("source").alias("_source")).agg(F.first("source_size").alias("source_size"), F.first("target").alias("target"), F.first("_epochs").alias("_epochs"), last.alias("_last")))
    small = edges.count() <= BROADCAST_SOURCES
    out = docs.select(F.struct(*columns).alias("_row"), "source", "doc_id", *_base(docs, weight, seed))
    out = out.join(F.broadcast(edges) if small else edges, F.col("source").eqNullSafe(F.col("_source")))
    within = F.coalesce(F.struct("_key", "doc_id", "_size") <= F.col("_last"), F.lit(False)) & (F.col("_size") > 0)
    out = out.withColumn("_times", F.col("_epochs") + within.cast("long")).where("_times > 0 and _size > 0")
    own = [F.col(f"_row.`{c}`").alias(c) for c in columns if c not in ("size", "source_size", "target", "taken", "times")]
    return out.select(*own, F.col("_size").alias("size"), "source_size", "target", (F.col("_times") * F.col("_size")).alias("taken"), F.col("_times").alias("times"))
