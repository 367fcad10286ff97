"""Recursive-matrix (Kronecker) graphs: 2^scale vertices, edge_factor * 2^scale edge tuples.

Each tuple descends ``scale`` times into one of four quadrants. The draw of a
level is a hash of (seed, edge, level), so any range of edges can be made
anywhere and again. ``md5`` draws equal those of the SQL oracle; ``xxhash64``
is the same design at scale.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The public benchmark's quadrant weights, edge factor, and a full-period affine permutation of labels.
QUADRANTS, EDGE_FACTOR = (0.57, 0.19, 0.19, 0.05), 16
MULTIPLIER, ADDEND = 1664525, 1013904223


def thresholds(abcd=QUADRANTS) -> tuple[int, int, int]:
    """Ends of the first three quadrants on a 32-bit draw."""
    ends, total = [], 0.0
    for q in abcd[:3]:
        total += q
        ends.append(round(round(total, 12) * 2**32))
    return tuple(ends)


def rmat_pairs(spark: SparkSession, scale: int, edge_factor: int = EDGE_FACTOR, abcd=QUADRANTS, seed: int = 42, permute: bool = True, draw: str = "md5") -> DataFrame:
    """edge_id, a, b: raw tuples, with repeats and loops."""
    t1, t2, t3 = thresholds(abcd)
    if draw == "md5":
        u = f"cast(conv(substr(md5(concat('{seed}:', id, ':', k)), 1, 8), 16, 10) as bigint)"
    else:
        u = f"(xxhash64({seed}L, id, k) & 4294967295L)"
    # One draw per level: the level's row bit is set in the last two quadrants, its column bit in the second and fourth.
    draws = F.expr(f"transform(sequence(1, {scale}), k -> {u})").alias("u")
    edges = spark.range(edge_factor << scale).select("id", draws)
    a = F.expr(f"aggregate(u, 0L, (s, x) -> s * 2 + if(x >= {t2}, 1, 0))")
    b = F.expr(f"aggregate(u, 0L, (s, x) -> s * 2 + if((x >= {t1} and x < {t2}) or x >= {t3}, 1, 0))")
    mix = (lambda c: (c * MULTIPLIER + ADDEND) % (1 << scale)) if permute else (lambda c: c)
    out = edges.select(F.col("id").alias("edge_id"), a.alias("a"), b.alias("b"))
    return out.select(mix(F.col("a")).alias("a"), mix(F.col("b")).alias("b"), "edge_id")


def rmat_edges(spark: SparkSession, scale: int, **options) -> DataFrame:
    """The raw tuples as edge_id, src, dst."""
    return rmat_pairs(spark, scale, **options).select("edge_id", F.col("a").alias("src"), F.col("b").alias("dst"))
