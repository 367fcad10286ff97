"""Personal data: fixed base patterns, and candidates judged by boosted trees.

Base spans follow their patterns exactly and always stay. Beside them, wider
patterns propose candidates (written-out addresses, local telephone numbers,
card-like numbers that fail the check digit, colon-separated addresses), which
may overlap; boosted trees score them from format and context features, and each
kind has a threshold calibrated for precision. What passes stays unless it touches a
base span or lies inside a better candidate; spans that only overlap in part both stay, since
either may be personal, and redaction takes their union. The trees are fitted once on the driver to generated examples
and become one SQL expression: texts pass through DataFrame functions only.

The patterns below give the matches of the plain forms in the contract without
their rescans of long runs: a match can only begin at the start of a run of its
first class, or where the match before it ended. Repeated groups are possessive, which
Java matches in a loop; otherwise a long chain of labels would overflow its stack.

Places come from running sums in blocks, overlaps from binary searches and short windows of
sorted spans, and texts are cut from blocks of characters, so a text of many spans costs
little more than its length.

Defined results. Null and empty texts have no spans. Rows that repeat give rows
each. An empty table gives an empty result. Further columns are ignored.
"""

from __future__ import annotations

import random

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from levelset.llm.common import memo, table

KINDS = ("email", "ip", "card", "phone")
#: Base patterns (first class possessive, begun at a run's start).
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"(?<![0-9])(?<![0-9][\x20-])[0-9](?:[\x20-]?[0-9]){12,18}(?![\x20-]?[0-9])",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: What a text must hold for a base pattern to be tried at all.
HINT = {"email": "@", "phone": "+"}
#: Candidate patterns of the method, wider than the base.
WIDE = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}\x20?(?:\(at\)|\[at\]|\{at\}|\x20at\x20|@)\x20?[A-Za-z0-9-]{1,63}\x20?(?:\(dot\)|\[dot\]|\{dot\}|\x20dot\x20|\.)\x20?[A-Za-z]{2,12}(?![A-Za-z0-9-])",
    "ip": r"(?<![0-9A-Fa-f:])(?:(?:[0-9A-Fa-f]{1,4}:){3,7}[0-9A-Fa-f]{1,4}|(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,6})(?![0-9A-Fa-f:])",
    "card": BASE["card"],
    "phone": r"(?<![0-9+.-])\(?[0-9]{2,4}\)?[\x20.-]{1,2}[0-9]{3,4}[\x20.-][0-9]{3,4}(?![0-9])",
}
#: A text without these cannot hold a candidate of the kind.
WIDE_HINT = {"email": r"\((?:at|dot)\)|\[(?:at|dot)\]|\{(?:at|dot)\}|\x20(?:at|dot)\x20|@\x20|\x20@|@[A-Za-z0-9-]{1,63}(?:\x20\.|\.\x20)", "ip": r"[0-9A-Fa-f]:[0-9A-Fa-f]{0,4}:", "card": BASE["card"], "phone": r"[0-9]{2}\)?[\x20.-]{1,2}[0-9]{3,4}[\x20.-][0-9]{3}"}
#: Words before a candidate that speak for each kind, and against all.
FOR = {"email": r"(?i)mail|contact|write|reach|send", "ip": r"(?i)\bip\b|addr|host|server|login", "card": r"(?i)card|visa|master|amex|credit|debit|pay", "phone": r"(?i)phone|call|tel\b|tel\.|fax|mobile|cell|whatsapp|contact"}
AGAINST = r"(?i)order|invoice|isbn|serial|version|build|model|article|page|item|ref|tracking|date"
CONTEXT = 40
FEATURES = ("kind", "length", "digits", "separators", "checked", "hit", "against", "joined_before", "joined_after", "distinct")
#: Boosting: rounds, depth, rate, least rows of a leaf; thresholds are calibrated to this precision.
ROUNDS, DEPTH, LEARNING, LEAF, PRECISION = 25, 3, 0.3, 5, 0.98


#: Values that one block of a running sum holds; code points of a block of text.
RUN, PIECE = 256, 4096


def running(df: DataFrame, values: str, name: str, zero: str, step: str) -> DataFrame:
    """Column ``name``: for each of the array column ``values`` (int) the fold of all before it.

    ``step`` is SQL over {x} and {y}, associative. Folding appends to an array, so it is done in blocks of RUN, whose own folds are
    folded again: the copies grow with n * RUN + (n / RUN)^2 instead of n^2.
    """
    fold = lambda over, of: f"aggregate({over}, named_struct('t', {zero}, 'out', cast(array() AS array<int>)), (s, v) -> named_struct('t', {step.format(x='s.t', y=of)}, 'out', concat(s.out, array(s.t))))"
    df = df.withColumn("_each", F.expr(f"CASE WHEN size({values}) > 0 THEN transform(sequence(0, (size({values}) - 1) div {RUN}), b -> {fold(f'slice({values}, b * {RUN} + 1, {RUN})', 'v')}) ELSE array() END"))
    df = df.withColumn("_base", F.expr(fold("_each", "v.t") + ".out"))
    # Arrays meet by zip_with: a column that only a lambda names would be worked out again for every element.
    within = f"zip_with(_each, _base, (e, b) -> transform(e.out, o -> {step.format(x='b', y='o')}))"
    return df.withColumn(name, F.expr(f"CASE WHEN size(_each) = 1 THEN _each[0].out ELSE flatten({within}) END")).drop("_each", "_base")


def piece(a: str, b: str) -> str:
    """SQL for the code points ``a`` to ``b`` (exclusive) of the text, from its blocks."""
    return f"substring(array_join(slice(_blocks, ({a}) div {PIECE} + 1, greatest(({b}) - 1, 0) div {PIECE} - ({a}) div {PIECE} + 1), ''), ({a}) % {PIECE} + 1, ({b}) - ({a}))"


def with_blocks(df: DataFrame) -> DataFrame:
    """Column ``_blocks``: _text in blocks of PIECE code points (a cut by position walks a string from its start)."""
    return df.withColumn("_blocks", F.expr(f"transform(sequence(0, greatest(length(_text) - 1, 0) div {PIECE}), b -> substring(_text, b * {PIECE} + 1, {PIECE}))"))


def _matches(df: DataFrame, name: str, pattern: str, guard: Column) -> DataFrame:
    """Column ``name``: (start, value) of all matches of ``pattern`` in _text, where ``guard`` holds."""
    none = F.array().cast("array<string>")
    df = df.withColumns({"_f": F.when(guard, F.regexp_extract_all("_text", F.lit(pattern), F.lit(0))).otherwise(none), "_p": F.when(guard, F.split("_text", pattern, -1)).otherwise(none)})
    df = df.withColumn("_m", F.expr("zip_with(_f, slice(_p, 1, size(_f)), (f, p) -> struct(f AS value, length(p) AS gap))")).drop("_f", "_p")
    df = running(df.withColumn("_n", F.expr("transform(_m, m -> m.gap + length(m.value))")), "_n", "_at", "0", "{x} + {y}")
    return df.withColumn(name, F.expr("zip_with(_at, _m, (a, m) -> struct(a + m.gap AS start, m.value AS value))")).drop("_m", "_n", "_at")


def _digits(v: Column) -> Column:
    return F.regexp_replace(v, r"[^0-9]", "")


def _valid(kind: str, v: Column) -> Column:
    if kind == "ip":
        part = r"0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
        return v.rlike(rf"^{part}(?:\.{part}){{3}}$")
    if kind == "card":
        return F.call_function("luhn_check", _digits(v))
    if kind == "phone":
        return F.length(_digits(v)).between(9, 15)
    return F.lit(True)


def _valid_of(kind: str):
    return lambda x: _valid(kind, x["value"])


def with_base_spans(docs: DataFrame) -> DataFrame:
    """Columns base_email, base_ip, base_card, base_phone: arrays of (start, value)."""
    for kind in KINDS:
        guard = F.instr("_text", HINT[kind]) > 0 if kind in HINT else F.col("_text").rlike(BASE[kind])
        docs = _matches(docs, f"base_{kind}", BASE[kind], guard)
        docs = docs.withColumn(f"base_{kind}", F.filter(f"base_{kind}", _valid_of(kind)))
    return docs


def features(kind: str, value: Column, before: Column, after: Column) -> dict[str, Column]:
    """Format and context features of one candidate."""
    n = _digits(value)
    flag = lambda c: F.coalesce(c, F.lit(False)).cast("double")
    return {
        "kind": F.lit(float(KINDS.index(kind))),
        "length": F.length(value).cast("double"),
        "digits": F.length(n).cast("double"),
        "separators": F.length(F.regexp_replace(value, r"[A-Za-z0-9]", "")).cast("double"),
        "checked": flag(F.call_function("luhn_check", n)) if kind == "card" else F.lit(0.0),
        "hit": flag(before.rlike(FOR[kind])),
        "against": flag(before.rlike(AGAINST)),
        "joined_before": flag(before.rlike(r"[A-Za-z0-9_#/=]$")),
        "joined_after": flag(after.rlike(r"^[A-Za-z0-9_%/=]")),
        "distinct": F.size(F.array_distinct(F.split(value, ""))).cast("double"),
    }


def _examples(seed: int = 5, n: int = 60) -> list[tuple[str, int, str, str, str]]:
    """Generated candidates: (kind, label, value, before, after)."""
    r = random.Random(seed)
    pick, digits = r.choice, lambda k: "".join(r.choice("0123456789") for _ in range(k))
    word = lambda: "".join(r.choice("abcdefghilmnoprstuv") for _ in range(r.randint(2, 8)))
    neutral = lambda: " ".join(word() for _ in range(5)) + " "
    out = []
    for _ in range(n):
        at, dot = pick([("(at)", "(dot)"), ("[at]", "[dot]"), (" at ", " dot "), (" @ ", ".")])
        out.append(("email", 1, f"{word()}{at}{word()}{dot}{pick(['com', 'org', 'net', 'de'])}", pick(["mail me: ", "contact ", "write to ", neutral()]), " " + word()))
        out.append(("email", 0, f"{word()} at {word()}. {word()}", neutral(), " " + word()))
        tel = pick(["({}) {}-{}", "{}-{}-{}", "{} {} {}", "{}.{}.{}"]).format(digits(3), digits(3), digits(4))
        out.append(("phone", 1, tel, pick(["call ", "phone: ", "tel. ", "my mobile is "]), pick([" ", ".", ", "])))
        out.append(("phone", 0, f"{digits(3)} {digits(3)} {digits(pick([3, 4]))}", pick(["order ", "item ", "ref ", neutral(), neutral()]), pick([" ", "%", "/"])))
        card = pick(["{}{}{}{}", "{} {} {} {}", "{}-{}-{}-{}"]).format(*(digits(4) for _ in range(4)))
        out.append(("card", 1, card, pick(["card ", "visa ", "credit card no ", "pay with "]), pick([" ", ".", ", "])))
        out.append(("card", 0, card, pick(["order ", "isbn ", "serial ", neutral(), neutral()]), pick([" ", ".", "_"])))
        v6 = ":".join("%x" % r.randrange(65536) for _ in range(8))
        out.append(("ip", 1, v6, pick(["ip ", "host ", "server at ", neutral()]), pick([" ", ".", ", "])))
        short = ":".join("%x" % r.randrange(65536) for _ in range(r.randint(1, 3))) + "::" + ":".join("%x" % r.randrange(65536) for _ in range(r.randint(1, 3)))
        out.append(("ip", 1, short, pick(["ip ", "host ", "server at ", "address "]), pick([" ", ".", ", "])))
        out.append(("ip", 0, f"{word()[:1]}{pick(['ad', 'be', 'de', 'ace'])}::{pick(['ad', 'be', 'add', 'dead'])}"[-9:], neutral(), pick([" ", "(", "<"])))
        out.append(("ip", 0, ":".join(digits(2) for _ in range(pick([4, 4, 5]))), pick(["build ", "version ", "date ", neutral()]), pick([" ", "."])))
    return out


def boosted(x: np.ndarray, y: np.ndarray) -> tuple[float, list]:
    """Gradient boosting for the logistic loss: (prior, trees); a tree is a leaf value or (feature, cut, low, high)."""
    prior = float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
    score, trees = np.full(len(y), prior), []

    def grow(rows: np.ndarray, g: np.ndarray, h: np.ndarray, depth: int):
        total = g[rows].sum(), h[rows].sum()
        best = (1e-9, None)
        if depth and len(rows) >= 2 * LEAF:
            for f in range(x.shape[1]):
                order = rows[np.argsort(x[rows, f], kind="stable")]
                v, a, b = x[order, f], np.cumsum(g[order]), np.cumsum(h[order])
                at = np.arange(LEAF - 1, len(order) - LEAF)  # the last of the low side
                at = at[v[at] < v[at + 1]]
                if len(at):
                    gain = a[at] ** 2 / (b[at] + 1) + (total[0] - a[at]) ** 2 / (total[1] - b[at] + 1) - total[0] ** 2 / (total[1] + 1)
                    k = int(gain.argmax())
                    if gain[k] > best[0]:
                        best = (float(gain[k]), (f, float((v[at[k]] + v[at[k] + 1]) / 2)))
        if best[1] is None:
            return round(float(total[0] / (total[1] + 1) * LEARNING), 6)
        f, cut = best[1]
        return f, cut, grow(rows[x[rows, f] <= cut], g, h, depth - 1), grow(rows[x[rows, f] > cut], g, h, depth - 1)

    def value(tree, v):
        while isinstance(tree, tuple):
            tree = tree[2] if v[tree[0]] <= tree[1] else tree[3]
        return tree

    for _ in range(ROUNDS):
        p = 1 / (1 + np.exp(-score))
        tree = grow(np.arange(len(y)), y - p, p * (1 - p), DEPTH)
        trees.append(tree)
        score += np.array([value(tree, v) for v in x])
    return prior, trees


def _as_sql(tree) -> str:
    if not isinstance(tree, tuple):
        return f"{tree}D"
    f, cut, low, high = tree
    return f"CASE WHEN c.{FEATURES[f]} <= {cut}D THEN {_as_sql(low)} ELSE {_as_sql(high)} END"


def _score_of(tree, v) -> float:
    while isinstance(tree, tuple):
        tree = tree[2] if v[tree[0]] <= tree[1] else tree[3]
    return tree


@memo
def _fitted(spark: SparkSession) -> tuple[str, dict[str, float]]:
    """The ensemble as SQL over a candidate ``c``, and each kind's threshold. Features come from the same expressions as in use."""
    rows = _examples()
    parts = []
    for kind in KINDS:
        each = spark.createDataFrame([(lab, v, b, a) for k, lab, v, b, a in rows if k == kind], "y int, v string, b string, a string")
        parts.append(each.select("y", *[c.alias(n) for n, c in features(kind, F.col("v"), F.col("b"), F.col("a")).items()]))
    table_ = [r for p in parts for r in p.collect()]
    x = np.array([[r[f] for f in FEATURES] for r in table_])
    y = np.array([r["y"] for r in table_], float)
    fold = np.arange(len(y)) % 3 == 0
    prior, trees = boosted(x[~fold], y[~fold])
    held = prior + np.array([sum(_score_of(t, v) for t in trees) for v in x])
    thresholds = {}
    for k, kind in enumerate(KINDS):
        at = np.flatnonzero(fold & (x[:, 0] == k))
        cuts = sorted({0.5, *np.round(1 / (1 + np.exp(-held[at])), 4)})
        good = [c for c in cuts if c >= 0.5 and (p := held[at] >= np.log(c / (1 - c))).any() and y[at][p].mean() >= PRECISION]
        thresholds[kind] = float(good[0]) if good else 0.999
    return " + ".join([f"{prior}D", *map(_as_sql, trees)]), thresholds


def _described(kind: str):
    """A match as a candidate: kind index, span and features."""

    def one(m):
        at, v = m["start"], m["value"]
        before, after = m["before"], m["after"]
        named = [c.alias(n) for n, c in features(kind, v, before, after).items()]
        return F.struct(F.lit(KINDS.index(kind)).alias("k"), at.alias("start"), (at + F.length(v)).alias("end"), *named)

    return one


def _above(threshold: float):
    return lambda c: c["score"] >= threshold


def with_added_spans(docs: DataFrame) -> DataFrame:
    """Column ``added``: array of (kind index, start, end, score) that the method adds to the base spans."""
    logit, thresholds = _fitted(docs.sparkSession)
    kept = []
    for kind in KINDS:
        docs = _matches(docs, f"wide_{kind}", WIDE[kind], F.col("_text").rlike(WIDE_HINT[kind]))
        k, end = KINDS.index(kind), "m.start + length(m.value)"
        context = f"{piece(f'greatest(m.start - {CONTEXT}, 0)', 'm.start')} AS before, {piece(end, f'{end} + 8')} AS after"
        docs = docs.withColumn(f"wide_{kind}", F.expr(f"transform(wide_{kind}, m -> struct(m.start AS start, m.value AS value, {context}))"))
        docs = docs.withColumn(f"_w{k}", F.transform(f"wide_{kind}", _described(kind))).drop(f"wide_{kind}")
        docs = docs.withColumn(f"_w{k}", F.expr(f"transform(_w{k}, c -> struct(c.k AS k, c.start AS start, c.end AS end, 1D / (1D + exp(-({logit}))) AS score))"))
        kept.append(F.filter(f"_w{k}", _above(thresholds[kind])))
    docs = docs.withColumn("_all", F.array_sort(F.transform(F.concat(*kept), lambda c: F.struct(c["start"].alias("start"), c["end"].alias("end"), c["k"].alias("k"), c["score"].alias("score"))))).drop(*[f"_w{k}" for k in range(len(KINDS))])
    docs = docs.withColumn("_free", F.expr(f"filter(_all, c -> NOT ({_touches_base()}))")).drop("_all")
    # Candidates of a kind do not overlap and are short, so what holds a candidate stands a few places before it, or begins with it.
    inside = "d.start <= c.start AND d.end >= c.end AND d.k <> c.k AND (d.score > c.score OR (d.score = c.score AND d.k < c.k))"
    return docs.withColumn("added", F.expr(f"filter(_free, (c, i) -> NOT exists(slice(_free, greatest(i - {NEAR}, 0) + 1, {NEAR} + {len(KINDS)}), d -> {inside}))")).drop("_free")


#: Candidates that can begin within the length of the longest one (160 characters, four kinds, 7 characters at least each).
NEAR = 96


def _touches_base() -> str:
    """SQL: whether a candidate ``c`` overlaps a base span. Base spans of a kind are in order and apart, so only the last that begins before the candidate's end can."""
    out = []
    for kind in KINDS:
        spans, middle = f"base_{kind}", "((s.low + s.high) div 2)"
        search = (  # how many begin before the end, by halving
            f"aggregate(sequence(0, 30), named_struct('low', 0, 'high', size({spans})), (s, j) -> CASE WHEN s.low >= s.high THEN s "
            f"WHEN get({spans}, cast({middle} AS int)).start < c.end THEN named_struct('low', cast({middle} + 1 AS int), 'high', s.high) "
            f"ELSE named_struct('low', s.low, 'high', cast({middle} AS int)) END, s -> s.low)"
        )
        last = f"get({spans}, {search} - 1)"
        out.append(f"(size({spans}) > 0 AND coalesce({last}.start + length({last}.value) > c.start, false))")
    return " OR ".join(out)


def _span_of(k: int):
    return lambda x: F.struct(F.lit(k).alias("k"), x["start"].alias("start"), (x["start"] + F.length(x["value"])).alias("end"))


def with_spans(docs: DataFrame) -> DataFrame:
    """``docs`` with base (arrays of k, start, end by kind then start), added, and spans (both, ordered likewise)."""
    docs = with_base_spans(with_blocks(docs.withColumn("_text", F.coalesce(F.col("text"), F.lit("")))))
    base = F.concat(*[F.transform(f"base_{kind}", _span_of(k)) for k, kind in enumerate(KINDS)])
    docs = with_added_spans(docs.withColumn("base", base))
    plain = F.transform("added", lambda c: F.struct(c["k"].alias("k"), c["start"].alias("start"), c["end"].alias("end")))
    return docs.withColumn("spans", F.array_sort(F.concat("base", plain)))


def digest(spans) -> Column:
    """kind:start:end of each span, comma-joined."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat(F.element_at(names, s["k"] + 1), F.lit(":"), s["start"].cast("string"), F.lit(":"), s["end"].cast("string"))), ",")


def personal_data(docs: DataFrame) -> DataFrame:
    """doc_id, counts of base spans by kind, base_sha256, spans for every row of ``docs``."""
    found = with_spans(docs.select("doc_id", "text"))
    counts = [F.size(f"base_{k}").cast("long").alias(f"n_{k}") for k in KINDS]
    return found.select("doc_id", *counts, F.sha2(digest(F.col("base")), 256).alias("base_sha256"), digest(F.col("spans")).alias("spans"))


def op5_pii(spark, sf_dir):
    return personal_data(table(spark, sf_dir, "documents"))


def redacted(docs: DataFrame) -> DataFrame:
    """``docs`` with every span of ``text`` replaced by its kind in brackets; n_chars follows where it exists.

    Spans of different kinds that overlap are replaced as one, under the first one's kind.
    """
    columns = docs.columns
    found = with_spans(docs.select(F.struct(*columns).alias("_row"), "text"))
    names = ", ".join(f"'[{k.upper()}]'" for k in KINDS)
    found = found.withColumn("_s", F.expr("array_sort(transform(spans, s -> struct(s.start AS start, s.end AS end, s.k AS k)))"))
    found = running(found.withColumn("_ends", F.expr("transform(_s, s -> s.end)")), "_ends", "_upto", "0", "greatest({x}, {y})")
    # A span that begins at or after all ends so far opens a gap of plain text and takes its kind's name.
    opens = f"CASE WHEN s.start >= u THEN concat({piece('u', 's.start')}, element_at(array({names}), s.k + 1)) ELSE '' END"
    text = F.concat(F.array_join(F.expr(f"zip_with(_s, _upto, (s, u) -> {opens})"), ""), F.expr(piece("array_max(_ends)", "length(_text)")))
    out = found.withColumn("_cuts", F.col("_s")).withColumn("text", F.when(F.size("_cuts") > 0, text).otherwise(F.col("_row.text")))
    made = {"text": F.col("text"), "n_chars": F.when(F.size("_cuts") > 0, F.length("text").cast("long")).otherwise(F.col("_row.n_chars") if "n_chars" in columns else None)}
    return out.select(*[made[c].alias(c) if c in made else F.col(f"_row.`{c}`").alias(c) for c in columns])
