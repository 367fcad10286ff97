"""URL filters: explicit host/path rules before an empirical-Bayes reputation of hosts.

Labelled page outcomes (bad or not) are counted by host, and each host's rate is
shrunk through a chain of beta-binomial priors: all pages -> public suffix ->
registered domain -> host. A host is blocked when a lower bound of its posterior
bad rate passes a threshold. All of it is DataFrame expressions.

Defined results. Null url, or one without ``://``: host and path empty, no rule
unless a rule has an empty host, judged by the reputation of the empty host. Rows
that repeat are judged each. An empty table gives an empty result. Extra columns
of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from levelset.llm.common import ascii_lower, cut, table

#: Fixed values: (verdict, rule).
RULES = (
    ("block", "com/en/"),
    ("allow", "example.com/en/7"),
    ("allow", "net/de/"),
    ("block", "example.net/de/8"),
    ("block", "org/es/"),
)
#: Public suffixes of two labels that hosts are cut at (others have one label).
TWO_LABEL_SUFFIXES = ("ac.uk", "co.jp", "co.nz", "co.uk", "com.au", "com.br", "com.cn", "gov.uk", "net.au", "org.au", "org.uk")
#: Parts of host names that mark a page as bad in the weak labels.
SPAM_PARTS = ("cheap-", "free-bets", "spam", "ads-", "casino", "pills", "porn", "viagra")
#: Weak labels: a page is bad below this number of visible words, or above this share of symbols.
MIN_WORDS, MAX_SYMBOL_SHARE = 20, 0.1
#: Posterior bound: mean - Z standard deviations must stay at or below BLOCK_RATE.
#: Six bad pages of six condemn a host whose domain has none else; three of three do not.
Z, BLOCK_RATE = 1.64, 0.5
#: Limits of the fitted prior weights (pseudo-pages).
MIN_WEIGHT, MAX_WEIGHT = 2.0, 200.0

INVISIBLE = r"(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<nav\b.*?</nav\s*>|<footer\b.*?</footer\s*>|<!--.*?-->|<[^>]*>"


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a url as columns; empty where there is no ``://``."""
    at = F.locate("://", url)
    rest = F.when(at > 0, F.substr(url, at + F.lit(3)))
    host = F.coalesce(F.regexp_extract(rest, r"^[^/?#]*", 0), F.lit(""))
    path = F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))
    return ascii_lower(host), path


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits and its verdict; both null where none fits. ``rules`` is a short driver-side list."""
    rule = verdict = F.lit(None).cast("string")
    for says, text in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        name, _, tail = text.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith("/" + tail)
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(says)).otherwise(verdict)
    return rule, verdict


def domain_and_suffix(host: Column) -> tuple[Column, Column]:
    """Registered domain and public suffix, by labels from the right."""
    two, one = F.substring_index(host, ".", -2), F.substring_index(host, ".", -1)
    longer = two.isin(*TWO_LABEL_SUFFIXES)
    return F.when(longer, F.substring_index(host, ".", -3)).otherwise(two), F.when(longer, two).otherwise(one)


def weak_outcomes(pages: DataFrame) -> DataFrame:
    """``pages`` with host, path and bad (0 or 1), labelled by what the page shows and by host name parts."""
    host, path = host_and_path(F.col("url"))
    seen = F.regexp_replace(F.coalesce(F.col("html"), F.lit("")), INVISIBLE, " ")
    words = F.size(F.filter(F.split(seen, r"[\x20\x09-\x0D]+"), lambda w: w != ""))
    symbols = F.length(seen) - F.length(F.translate(seen, "#*$%|", ""))
    spam = host.rlike("|".join(SPAM_PARTS))
    bad = spam | (words < MIN_WORDS) | (symbols > MAX_SYMBOL_SHARE * F.length(seen))
    return pages.select("page_id", "url", host.alias("host"), path.alias("path"), bad.cast("long").alias("bad"))


def _shrunk(units: DataFrame, parents: DataFrame | None, key: str, parent: str | None, name: str) -> DataFrame:
    """``units`` (key, parent, n, k) with the prior mean and the fitted prior weight of its level.

    The weight is the moment estimate for beta-binomial counts around the parents' means:
    it compares the spread of unit rates with what binomial noise alone would give.
    """
    prior = units.crossJoin(parents) if parent is None else units.join(parents, parent)
    p, n, k = F.col("prior"), F.col("n"), F.col("k")
    noise = F.sum(p * (1 - p))
    spread = F.sum((k - n * p) * (k - n * p) / n)
    load = F.sum((n - 1) * p * (1 - p))
    fitted = prior.agg(noise.alias("a"), spread.alias("b"), load.alias("c"))
    excess = F.col("b") - F.col("a")
    rho = F.when(F.col("c") > 0, excess / F.col("c"))
    weight = F.when(rho > 0, 1 / rho - 1).otherwise(F.lit(MAX_WEIGHT))
    fitted = fitted.select(F.coalesce(F.least(F.greatest(F.round(weight, 6), F.lit(MIN_WEIGHT)), F.lit(MAX_WEIGHT)), F.lit(MAX_WEIGHT)).alias("w"))
    return prior.crossJoin(F.broadcast(fitted)).withColumn(name, (k + F.col("w") * p) / (n + F.col("w")))


def host_reputation(outcomes: DataFrame, z: float = Z, block_rate: float = BLOCK_RATE) -> DataFrame:
    """One row per host: n, k, posterior mean, lower bound, verdict. ``outcomes`` needs host and bad (null: unlabelled)."""
    counts = outcomes.where("bad is not null").groupBy("host").agg(F.count("*").alias("n"), F.sum("bad").alias("k"))
    domain, suffix = domain_and_suffix(F.col("host"))
    # Counts per host are the last thing that depends on pages: written once, every level of the chain starts from them.
    counts = cut(counts.select("host", domain.alias("domain"), suffix.alias("suffix"), "n", "k"))
    per_domain = counts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    per_suffix = per_domain.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    # One row: the rate over all pages, with one page of each kind added so that it is never 0 or 1.
    root = per_suffix.agg(((F.sum("k") + 1) / (F.sum("n") + 2)).alias("prior"))
    suffixes = _shrunk(per_suffix, F.broadcast(root), "suffix", None, "mean").select("suffix", F.col("mean").alias("prior"))
    domains = cut(_shrunk(per_domain, suffixes, "domain", "suffix", "mean").select("domain", F.col("mean").alias("prior")))
    hosts = _shrunk(counts, domains, "host", "domain", "mean")
    total = F.col("n") + F.col("w")
    bound = F.col("mean") - z * F.sqrt(F.col("mean") * (1 - F.col("mean")) / (total + 1))
    return hosts.select("host", "n", "k", F.round("mean", 6).alias("mean"), F.round(bound, 6).alias("bound"), F.when(F.round(bound, 6) > block_rate, "block").otherwise("allow").alias("reputation"))


def url_filter(pages: DataFrame, rules=RULES, outcomes: DataFrame | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict, rate, bound for every row of ``pages``.

    ``outcomes`` (host, bad) are the labelled pages; by default the weak labels of ``pages`` itself.
    Counts are combined map-side, and the reputation joins on the host; adaptive execution
    splits a host that holds many rows.
    """
    pages = pages.select("page_id", "url", "html")
    host, path = host_and_path(F.col("url"))
    reputation = host_reputation(weak_outcomes(pages) if outcomes is None else outcomes)
    rule, says = rule_of(F.col("host"), F.col("path"), rules)
    judged = pages.select("page_id", host.alias("host"), path.alias("path")).join(reputation.select("host", "mean", "bound", "reputation"), "host", "left")
    return judged.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(says, F.col("reputation"), F.lit("allow")).alias("verdict"), F.col("mean").alias("host_rate"), F.col("bound").alias("host_bound"))


def op2_url_filter(spark, sf_dir):
    return url_filter(table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")
