"""Host-level quality rules.

Every text is checked by rules. Failures are summed per host (here the column
``source``), each host's failure rate is shrunk by a beta prior fitted to all
hosts, and the host's verdict joins back to its documents. A document that fails the base
rules goes. Of the others, all go where the host is blocked: the lower bound of its rate is above
``BLOCK_RATE``. One that fails a further rule goes too, unless its host is trusted: the upper bound of
the host's rate is at most ``TRUST_RATE`` and at most the mean of all hosts, so that one odd document of a host that is better
than most is not held against it.

Defined results. Null and empty texts: no words, base_failed. Null source: a
host of its own. Rows that repeat count each. An empty table gives an empty
result. Further columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.llm.common import SPACES, cut, per_text, table

SYMBOLS = "#*$%&|<>"
#: Further rules: symbols per word, share of repeated lines' words, mean word length.
MAX_SYMBOLS_PER_WORD, MAX_DUP_LINES, WORD_LENGTH = 0.1, 0.3, (2.0, 12.0)
#: A host is blocked when its shrunk failure rate less Z deviations is above the first, trusted when the rate and Z
#: deviations are at most the second and at most the mean rate.
BLOCK_RATE, TRUST_RATE, Z = 0.5, 0.25, 2.0


def _covered_by_repeats(words: list[bytes]) -> int:
    """Words that lie in a 3-word window which occurs twice or more."""
    n = len(words) - 2
    if n < 2:
        return 0
    seen: dict[bytes, int] = {}
    put = seen.setdefault
    ids = np.fromiter((put(w, len(seen)) for w in words), np.int64, len(words))
    v = len(seen)
    if v == len(words):
        return 0
    if v < 2_000_000:
        keys = (ids[:-2] * v + ids[1:-1]) * v + ids[2:]
    else:  # two exact steps where three ids do not fit 63 bits
        _, pair = np.unique(ids[:-1] * v + ids[1:], return_inverse=True)
        keys = pair[:-1] * v + ids[2:]
    order = np.argsort(keys, kind="stable")
    same = keys[order[1:]] == keys[order[:-1]]
    if not same.any():
        return 0
    again = np.zeros(n, bool)
    again[order[1:][same]] = True
    again[order[:-1][same]] = True
    cover = np.zeros(len(words), bool)
    cover[:-2] |= again
    cover[1:-1] |= again
    cover[2:] |= again
    return int(cover.sum())


def _measure(keys: list, texts: list[str]) -> dict:
    out = {"doc_id": keys, "n_words": [], "word_chars": [], "n_symbols": [], "n_dup_lines": [], "n_repeat_words": []}
    for t in texts:
        words = t.encode().split()
        lines = [x for x in t.split("\n") if x.strip(SPACES)]
        out["n_words"].append(len(words))
        out["word_chars"].append(len(t) - sum(map(t.count, SPACES)))
        out["n_symbols"].append(sum(map(t.count, SYMBOLS)))
        out["n_dup_lines"].append(len(lines) - len(set(lines)))
        out["n_repeat_words"].append(_covered_by_repeats(words))
    return out


def measures(docs: DataFrame) -> DataFrame:
    """doc_id, source and the counts of the rules for every row."""
    key = F.struct(F.col("doc_id"), F.col("source"))

    def work(keys, texts):
        return _measure(keys, texts)

    kind = f"struct<doc_id:{dict(docs.dtypes)['doc_id']},source:string>"
    rows = per_text(docs.select(key.alias("doc_id"), "text"), work, f"doc_id {kind}, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long")
    return rows.select(F.col("doc_id.doc_id").alias("doc_id"), F.col("doc_id.source").alias("source"), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def judged(rows: DataFrame) -> DataFrame:
    """base_failed and failed (a further rule) for each row of ``measures``."""
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    further = (F.col("n_symbols") > MAX_SYMBOLS_PER_WORD * F.col("n_words")) | (F.col("n_dup_lines") * 10 > MAX_DUP_LINES * F.col("n_words")) | ~(F.col("word_chars") / F.greatest(F.col("n_words"), F.lit(1))).between(*WORD_LENGTH)
    return rows.withColumn("base_failed", base).withColumn("failed", further & (F.col("n_words") > 0))


def host_verdicts(rows: DataFrame, z: float = Z, block_rate: float = BLOCK_RATE, trust_rate: float = TRUST_RATE) -> DataFrame:
    """source, n, fails, rate (posterior mean), blocked, trusted. The prior is the moment fit over all hosts."""
    hosts = rows.groupBy("source").agg(F.count("*").alias("n"), F.sum((F.col("failed") | F.col("base_failed")).cast("long")).alias("fails"))
    p = (F.sum("fails") + 1) / (F.sum("n") + 2)
    root = hosts.agg(p.alias("p"))
    noise = F.sum(F.col("p") * (1 - F.col("p")))
    around = F.sum((F.col("fails") - F.col("n") * F.col("p")) * (F.col("fails") - F.col("n") * F.col("p")) / F.col("n"))
    load = F.sum((F.col("n") - 1) * F.col("p") * (1 - F.col("p")))
    fit = hosts.crossJoin(F.broadcast(root)).groupBy("p").agg(noise.alias("a"), around.alias("b"), load.alias("c"))
    rho = F.when(F.col("c") > 0, (F.col("b") - F.col("a")) / F.col("c"))
    weight = F.greatest(F.lit(2.0), F.least(F.lit(500.0), F.coalesce(F.when(rho > 0, 1 / rho - 1), F.lit(500.0))))
    prior = fit.select("p", F.round(weight, 6).alias("w"))
    rate = (F.col("fails") + F.col("w") * F.col("p")) / (F.col("n") + F.col("w"))
    deviation = F.sqrt(F.col("rate") * (1 - F.col("rate")) / (F.col("n") + F.col("w") + 1))
    out = hosts.crossJoin(F.broadcast(prior)).withColumn("rate", rate)
    low, high = F.round(F.col("rate") - z * deviation, 6), F.round(F.col("rate") + z * deviation, 6)
    trusted = (high <= trust_rate) & (high <= F.round("p", 6))
    return out.select("source", "n", "fails", F.round("rate", 6).alias("rate"), (low > block_rate).alias("blocked"), trusted.alias("trusted"))


def host_rules(docs: DataFrame) -> DataFrame:
    """The rule counts of every row with base_failed, kept and the host's shrunk rate.

    Texts are measured once; hosts are pre-aggregated before the shuffle, and the verdict joins on the
    host, which adaptive execution splits where one host holds many rows.
    """
    rows = cut(judged(measures(docs)))
    verdicts = host_verdicts(rows).select(F.col("source").alias("_s"), "rate", "blocked", "trusted")
    out = rows.join(verdicts, rows["source"].eqNullSafe(F.col("_s")), "left").drop("_s")
    is_ = lambda c: F.coalesce(F.col(c), F.lit(False))
    kept = ~F.col("base_failed") & ~is_("blocked") & (~F.col("failed") | is_("trusted"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), F.col("rate").alias("host_rate"))


def op8_host_rules(spark, sf_dir):
    return host_rules(table(spark, sf_dir, "documents")).drop("host_rate")
