"""Graphs derived from the given tables: undirected pairs (a, b), repeats and loops left in.

A vertex is ``key * 8 + kind`` with kinds 0 customer, 1 order, 2 part, 3 supplier,
4 nation, 5 user, 6 property value, 7 region.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from levelset.operators.dictionary import vertex_dictionary
from levelset.sources.rmat import rmat_pairs
from levelset.sources.tables import table

KINDS = ("customer", "order", "part", "supplier", "nation", "user", "value", "region")


def vertex(column: str, kind: str):
    return F.col(column).cast("long") * 8 + KINDS.index(kind)


def _pairs(df: DataFrame, a: str, ka: str, b: str, kb: str) -> DataFrame:
    return df.select(vertex(a, ka).alias("a"), vertex(b, kb).alias("b"))


def _lines(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_custkey").join(table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))


def order_part(spark, d):
    return _pairs(table(spark, d, "lineitem"), "l_orderkey", "order", "l_partkey", "part")


def cust_part(spark, d):
    return _pairs(_lines(spark, d), "o_custkey", "customer", "l_partkey", "part")


def cust_supp(spark, d):
    return _pairs(_lines(spark, d), "o_custkey", "customer", "l_suppkey", "supplier")


def part_supp(spark, d):
    return _pairs(table(spark, d, "lineitem"), "l_partkey", "part", "l_suppkey", "supplier")


def part_part(spark, d):
    one = table(spark, d, "lineitem").select("l_orderkey", F.col("l_partkey").alias("p")).distinct()
    return one.join(one.withColumnRenamed("p", "q"), "l_orderkey").where("p < q").select(vertex("p", "part").alias("a"), vertex("q", "part").alias("b"))


def entity(spark, d):
    t = lambda name: table(spark, d, name)
    parts = [
        _pairs(t("nation"), "n_regionkey", "region", "n_nationkey", "nation"),
        _pairs(t("customer"), "c_nationkey", "nation", "c_custkey", "customer"),
        _pairs(t("orders"), "o_custkey", "customer", "o_orderkey", "order"),
        _pairs(t("lineitem"), "l_orderkey", "order", "l_partkey", "part"),
        _pairs(t("lineitem"), "l_partkey", "part", "l_suppkey", "supplier"),
        _pairs(t("supplier"), "s_suppkey", "supplier", "s_nationkey", "nation"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def user_k(spark, d):
    return table(spark, d, "events").select(vertex("user_id", "user").alias("a"), (F.get_json_object("props", "$.k").cast("long") * 8 + 6).alias("b"))


def order_chain(spark, d):
    following = F.lead("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    return table(spark, d, "orders").select(vertex("o_orderkey", "order").alias("a"), (following * 8 + 1).alias("b")).where("b is not null")


def page_targets(spark, d) -> DataFrame:
    """page_id and the target of each link of its html."""
    return table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("target"))


def page_link(spark, d):
    targets = page_targets(spark, d)
    ids = vertex_dictionary(targets, "target")
    return targets.join(ids, "target").select((F.col("page_id") * 2).alias("a"), (F.col("id") * 2 + 1).alias("b"))


def turns(spark, d):
    following = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    return table(spark, d, "conversations").select((F.col("conv_id") * 64 + F.col("turn")).alias("a"), (F.col("conv_id") * 64 + following).alias("b")).where("b is not null")


def user_succ(spark, d):
    """Users of consecutive events. Events are ordered within days; the last of a day is followed by the first of the next day that has any, found among one row per day."""
    e = table(spark, d, "events").select(F.struct("ts", "event_id", "user_id").alias("e"), F.to_date("ts").alias("day"))
    within = e.select("day", F.col("e.user_id").alias("a"), F.lead("e.user_id").over(Window.partitionBy("day").orderBy("e")).alias("b")).where("b is not null").select("a", "b")
    ends = e.groupBy("day").agg(F.min("e").alias("first"), F.max("e").alias("last"))
    across = ends.select(F.col("last.user_id").alias("a"), F.lead("first.user_id").over(Window.orderBy("day")).alias("b")).where("b is not null")
    return _pairs(within.unionByName(across), "a", "user", "b", "user")


#: Vectors that one pass of the nearest neighbours holds on every executor, and neighbours.
KNN_BLOCK, KNN = 8_192, 8


def knn8(spark, d):
    """The eight nearest by cosine (rounded to six places, ties by smaller id): all rows against the vectors in blocks of a bounded size.

    Exact and so quadratic; a fixture for tables of vectors that a query set may have, not for 100 TB.
    """
    import numpy as np
    import pyarrow as pa

    rows = table(spark, d, "embeddings").select("vec_id", "embedding")
    blocks, best = -(-rows.count() // KNN_BLOCK), None
    unit = lambda x: x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("cosine", pa.float64())])
    for k in range(blocks):
        got = rows.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == k).toArrow()
        held = spark.sparkContext.broadcast((got["vec_id"].to_numpy(), unit(np.stack(got["embedding"].to_numpy()).astype(np.float64))))

        def near(batches, held=held):
            ids, vectors = held.value
            for batch in batches:
                own = batch.column(0).to_numpy()
                if not len(own):
                    continue
                cosine = np.round(unit(np.stack(batch.column(1).to_numpy(zero_copy_only=False)).astype(np.float64)) @ vectors.T, 6)
                cosine[own[:, None] == ids] = -2.0
                order = np.lexsort((np.broadcast_to(ids, cosine.shape), -cosine), axis=1)[:, :KNN]
                some = np.take_along_axis(cosine, order, 1)
                keep = some > -2.0
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(own, order.shape[1])[keep.ravel()]), pa.array(ids[order][keep]), pa.array(some[keep])], schema=schema)

        part = rows.mapInArrow(near, "a bigint, b bigint, cosine double")
        best = part if best is None else best.unionByName(part)
    place = F.row_number().over(Window.partitionBy("a").orderBy(F.col("cosine").desc(), "b"))
    return best.withColumn("k", place).where(F.col("k") <= KNN).select("a", "b")


#: Words of a shared run, and the most documents a run may join (more is boilerplate, and the bound of pairs per run).
RUN_WORDS, RUN_DOCS = 8, 20


def doc_near(spark, d):
    """Documents that share a run of words which few documents have. Runs of too many documents are told by a bounded set, so no group is collected whole."""
    words = F.filter(F.split(F.lower("text"), r"[\x20\x09-\x0D]+"), lambda w: w != "")
    docs = table(spark, d, "documents").select("doc_id", words.alias("w")).where(F.size("w") >= RUN_WORDS)
    starts = F.sequence(F.lit(1), F.size("w") - (RUN_WORDS - 1))
    runs = docs.select("doc_id", F.explode(F.array_distinct(F.transform(starts, lambda i: F.array_join(F.slice("w", i, RUN_WORDS), " ")))).alias("run"))
    runs = runs.select("doc_id", F.md5(F.col("run").cast("binary")).alias("run"))
    few = runs.groupBy("run").agg(F.count("*").alias("n"), F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where(F.col("n").between(2, RUN_DOCS))
    pairs_ = few.where("n = 2").select(F.col("low").alias("a"), F.col("high").alias("b"))
    more = runs.join(few.where("n > 2").select("run"), "run").groupBy("run").agg(F.collect_set("doc_id").alias("d"))
    crossed = more.select(F.explode("d").alias("a"), "d").select("a", F.explode("d").alias("b")).where("a < b")
    return pairs_.where("a < b").unionByName(crossed).distinct()


def rmat(spark, d=None, scale: int = 10):
    return rmat_pairs(spark, scale)


FIXTURES = {f.__name__: f for f in (order_part, cust_part, cust_supp, part_supp, part_part, entity, user_k, user_succ, order_chain, page_link, knn8, doc_near, turns, rmat)}


def pairs(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name.startswith("rmat"):
        return rmat(spark, sf_dir, int(name[6:]) if name.startswith("rmat_s") else 10)
    return FIXTURES[name](spark, sf_dir)
