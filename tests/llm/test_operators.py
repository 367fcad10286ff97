"""Each operator against a brute-force version or held-out accuracy, and on awkward rows."""

import hashlib
import math
import random
import re
import tracemalloc
import zlib

import duckdb
import numpy as np
import pandas as pd
import pytest
import xxhash
from pyspark.sql import functions as F

from levelset.llm import decontaminate, host_rules, html_text, licenses, lm_score, mixing, oracles, pii, simhash, toxicity, url_filter

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and columns whose names clash."""
    rows = [
        (1, None, "en", "a", 0), (2, "", None, None, None), (3, "   \n\t", "en", "a", 5), (None, "null id has words here", "en", "a", 22), (4, "one two three four five", "en", "b", 23),
        (4, "one two three four five", "en", "b", 23), (5, "word " * 30_000, "en", "a", 150_000), (6, "é ü 漢字 \U0001f600 a@b.co +1 (555) 123-4567", "de", "c", 40),
    ]
    return spark.createDataFrame(rows, DOCS).withColumns({"_key": F.lit(1), "size": F.lit("x"), "score": F.lit(2.0), "fp": F.lit(3), "spans": F.lit("y")})


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


def lower(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)


def frame(spark, sf, key):
    con = duckdb.connect()
    for t in ("documents", "pages", "benchmark", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con.execute(oracles.SQL[key]).df()


@pytest.mark.parametrize("key", sorted(oracles.SQL))
def test_queries_equal_sql(spark, sf, key):
    from levelset.llm.registry import queries

    got, want = queries()[key](spark, sf).toPandas(), frame(spark, sf, key)
    cols = sorted(want.columns)
    assert sorted(got.columns) == cols
    clean = lambda f: sorted(repr(tuple(None if pd.isna(v) else round(float(v), 5) if isinstance(v, (int, float, np.number)) and not isinstance(v, bool) else str(v) for v in row)) for row in f[cols].itertuples(index=False))
    assert clean(got) == clean(want)


# 1. Main text


def test_main_text_of_unseen_layouts():
    net, r = html_text.trained(), random.Random(77)
    right = wrong = 0
    for _ in range(80):
        source, labels = html_text.generated_page(r)
        blocks = html_text.blocks_of(source)
        assert len(blocks) == len(labels)
        kept = [v > 0 and not any(t in html_text.NEVER for t, _ in path) for (_, path, _), v in zip(blocks, net.logits([blocks])[0])]
        right += sum(a == bool(b) for a, b in zip(kept, labels))
        wrong += sum(a != bool(b) for a, b in zip(kept, labels))
    assert wrong < 0.02 * right


def test_main_text_of_given_pages(spark, sf):
    from html import unescape

    pages = spark.read.parquet(f"{sf}/pages.parquet")
    got = {r["page_id"]: r for r in html_text.main_text(pages).collect()}
    for r in pages.collect():
        inner = re.search("<article>(.*)</article>", r["html"], re.S).group(1)
        blocks = [" ".join(unescape(re.sub("<[^>]*>", "", x.replace("<br>", " "))).split()) for x in re.split("</?p>|</?h1>", inner)]
        assert got[r["page_id"]]["text"] == "\n\n".join(b for b in blocks if b)
        assert got[r["page_id"]]["n_chars"] == len(got[r["page_id"]]["text"])


def test_main_text_of_awkward_pages(spark):
    rows = [(1, None, None), (2, "u", ""), (3, "u", "<script>if (a < b) { x = '</p>' }"), (None, "u", "<article><p>a &lt;b&gt; &amp;amp; c\n d</article>"), (5, "u", "<p " + "x" * 50_000), (6, "u", "plain " * 50_000)]
    got = html_text.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()
    assert [r["text"] for r in got][:3] == ["", "", ""] and len(got) == 6
    assert html_text.blocks_of(rows[3][2])[0][0] == "a <b> &amp; c d"
    assert html_text.main_text(spark.createDataFrame([], "page_id bigint, url string, html string")).count() == 0


@pytest.mark.parametrize("before", ["<html><head><meta charset=utf-8><body>", "<head><title>t</title><script>s</script>", "<button>", "<p><select>", "<svg><path d=''>", "<svg class=x />", "<object data=x>", "<noscript><svg></noscript>", "<svg>a<svg>b</svg>c</svg>", "<template><button></template>", "<title-bar>"])
def test_open_elements_hide_no_text(before):
    words = "One long sentence of the article stands here, and another one follows it."
    page = f"{before}<article><p>{words}</p><p>{words}<button>x</button><svg><title>x</title></svg></p></article><svg></svg>"
    assert [b[0] for b in html_text.blocks_of(page)] == [words, words]
    assert html_text.blocks_of("<p>a<title>b")[0][0] == html_text.blocks_of("<p>a<!-- b")[0][0] == "a"


def test_formulas_are_text():
    assert [b[0] for b in html_text.blocks_of("<p>so <math><mi>x</mi><mo>=</mo><mn>2</mn></math> holds</p>")] == ["so x=2 holds"]


def test_sums_of_features_equal_dense_products():
    r, net = random.Random(3), html_text.Labeller()
    pages = [html_text.blocks_of(html_text.generated_page(r)[0]) for _ in range(20)]
    f = html_text.Features(pages)
    p, w = f.dense()
    want = np.concatenate([np.tanh(p @ net.p["P"]), np.tanh(w @ net.p["W"]), f.counts], axis=1)
    assert np.allclose(net.inputs(f), want, atol=1e-5) and len(f) == sum(map(len, pages))


def test_long_and_deep_pages_stay_small():
    net = html_text.trained()
    page = "<article>" + "".join(f"<p>word {k % 97}." for k in range(20_000))
    assert len(page) > 200_000
    tracemalloc.start()
    text = html_text.main_texts(net, [page])[0]
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 150_000_000 and isinstance(text, str)
    deep = html_text.blocks_of("<nav>" + "<div>a" * 50_000 + "</span>" * 50_000)
    assert len(deep) == 50_000 and all(path[0][0] == "nav" and len(path) <= html_text.DEPTH + 1 for _, path, _ in deep)


# 2. Urls


def test_url_rules_and_reputation(spark):
    urls = ["http://A.example.com/en/7?x", "http://example.com/en/1", "https://sub.example.net/de/8", "http://x.org/es/", "http://notcom/en/", None, "no scheme", "http://host.net#f", "http://x.org/es"]
    pages = spark.createDataFrame([(k, u, None) for k, u in enumerate(urls)], "page_id bigint, url string, html string")
    outcomes = spark.createDataFrame([("bad.example.com", 1)] * 50 + [("good.example.com", 0)] * 50 + [("bad.example.com", None)], "host string, bad bigint")
    got = {r["page_id"]: r for r in url_filter.url_filter(pages, outcomes=outcomes).collect()}
    assert [got[k]["rule"] for k in range(9)] == ["example.com/en/7", "com/en/", "example.net/de/8", "org/es/", None, None, None, None, None]
    assert got[0]["host"] == "a.example.com" and got[0]["path"] == "/en/7" and got[5]["host"] == got[6]["path"] == "" and got[7]["host"] == "host.net"
    reputation = {r["host"]: r["reputation"] for r in url_filter.host_reputation(outcomes).collect()}
    assert reputation == {"bad.example.com": "block", "good.example.com": "allow"}
    assert url_filter.url_filter(pages.limit(0)).count() == 0


def test_few_pages_do_not_condemn_a_host(spark):
    outcomes = spark.createDataFrame([("one.example.com", 1)] + [(f"h{k}.example.com", 0) for k in range(40)], "host string, bad bigint")
    assert url_filter.host_reputation(outcomes).where("reputation = 'block'").isEmpty()


def test_reputation_blocks_hosts_of_the_given_pages(spark, sf):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    got = url_filter.url_filter(pages)
    assert not got.where("rule is null and verdict = 'block'").isEmpty()
    assert not got.where("rule is null and verdict = 'allow'").isEmpty()


# 3. Decontamination


def brute(windows, text, budget):
    """Is any window within its budget of some substring of the text?"""
    for w in windows:
        row = [0] * (len(text) + 1)
        for i, a in enumerate(w, 1):
            new = [i]
            for j, b in enumerate(text, 1):
                new.append(min(row[j - 1] + (a != b), row[j] + 1, new[j - 1] + 1))
            row = new
        if min(row) <= budget(len(w)):
            return True
    return False


def test_decontamination_equals_full_alignment(spark):
    r = random.Random(1)
    say = lambda n: "".join(r.choice("abcde ") for _ in range(n)).strip()
    items = [(k, say(n)) for k, n in enumerate((40, 64, 90, 150, 23, 12, 8))]
    rows = []
    for k in range(90):
        item = r.choice(items)[1]
        a = r.randrange(max(1, len(item) - 30))
        piece = list(item[a : a + r.choice([40, 64, 80, 200])])
        for _ in range(r.choice([0, 0, 1, 2, 3, 4])):
            at = r.randrange(len(piece))
            piece[at : at + 1] = r.choice([[], ["x"], [piece[at], "y"]])
        rows.append((k, say(r.randrange(50)) + " " + "".join(piece) + " " + say(r.randrange(60))))
    got = {(x["doc_id"], x["item_id"]) for x in decontaminate.contaminated(spark.createDataFrame(rows, "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")).collect()}
    flat = lambda t: " ".join(t.lower().split(" ")) if "  " not in t else re.sub(" +", " ", t)
    want = set()
    for item_id, item in items:
        item = flat(item)
        if len(item) < decontaminate.Q:
            continue
        n = min(64, len(item))
        windows = [item[s : s + n] for s in sorted({*range(0, len(item) - n + 1, 16), len(item) - n})]
        want |= {(k, item_id) for k, t in rows if brute(windows, flat(t), lambda n: 3 * n // 64)}
    assert got == want and len(want) > 8


def test_a_benchmark_of_several_passes(spark, odd, monkeypatch):
    items = spark.createDataFrame([(k, " ".join(f"w{k}x{i}" for i in range(20))) for k in range(8)], "item_id bigint, text string")
    texts = [(k, f"before it {r['text']} and after") for k, r in enumerate(items.where("item_id % 3 = 0").collect())] + [(7, "a clean text"), (8, None), (0, "a clean text of the same id")]
    docs = spark.createDataFrame(texts, "doc_id bigint, text string").withColumn("_contaminated", F.lit("x"))
    run = lambda: (decontaminate.contaminated(docs, items).collect(), decontaminate.clean_documents(docs, items).collect())
    one = run()
    monkeypatch.setattr(decontaminate, "PASS_CHARS", 300)
    several = run()
    assert sorted(one[0]) == sorted(several[0]) and {r["item_id"] for r in one[0]} == {0, 3, 6}
    assert sorted(map(repr, one[1])) == sorted(map(repr, several[1])) and len(one[1]) == 3
    assert decontaminate.clean_documents(odd, items).columns == odd.columns


def test_decontamination_of_awkward_rows(spark, odd, none):
    items = spark.createDataFrame([(1, None), (2, ""), (3, "word " * 20), (3, "word " * 20)], "item_id bigint, text string")
    assert {r["doc_id"] for r in decontaminate.contaminated(odd, items).collect()} == {5}
    assert decontaminate.contaminated(none, items).count() == decontaminate.contaminated(odd, items.limit(0)).count() == 0
    kept = decontaminate.clean_documents(odd, items)
    assert kept.columns == odd.columns and kept.count() == odd.count() - 1


# 4. Language-model scores


def test_scores_of_awkward_rows(spark, odd, none):
    got = {(r["doc_id"], r["n_words"]): r["score"] for r in lm_score.lm_scores(odd).collect()}
    assert got[(1, 0)] is None and got[(2, 0)] is None and (None, 5) in got and got[(4, 5)] == 0.0 - 0.0 or got[(4, 5)] <= 0
    assert lm_score.lm_scores(none).count() == 0


def test_packed_and_relational_scores_agree(spark, docs, odd, none):
    for rows, order in ((odd, 3), (docs, 3), (odd, 1)):
        near = lambda d: sorted((str(r["doc_id"]), r["n_words"], r["n_backoff"], r["score"] if r["score"] is None else round(r["score"], 4)) for r in d.collect())
        packed, plain = near(lm_score.lm_scores(rows, order=order)), near(lm_score.relational_scores(rows, order=order))
        assert [r[:3] for r in packed] == [r[:3] for r in plain]
        assert all(a[3] == b[3] or abs(a[3] - b[3]) < 1e-3 for a, b in zip(packed, plain))
    assert lm_score.relational_scores(none).count() == 0


def test_orders_and_copies(spark):
    rows = spark.createDataFrame([(1, "a b c d"), (2, "A b c d"), (3, "x y z")], "doc_id bigint, text string")
    two, one = ({r["doc_id"]: r for r in lm_score.lm_scores(rows, order=n).collect()} for n in (2, 1))
    assert two[1]["score"] > two[3]["score"] and one[3]["n_backoff"] == 3
    assert math.isclose(one[3]["score"], -math.log(8), abs_tol=1e-5)


def test_equal_rows_in_several_blocks(spark, monkeypatch):
    same = lambda parts: spark.range(0, 4, 1, parts).select(F.lit(1).alias("doc_id"), F.lit("a b c d").alias("text"))
    one, four = (lm_score.lm_scores(same(n)).collect() for n in (1, 4))
    assert len(four) == 4 and sorted(four) == sorted(one)
    monkeypatch.setattr(lm_score, "BLOCK_CHARS", 4)
    batch = lm_score.pa.RecordBatch.from_pydict({"doc_id": [1, 1], "text": ["a b c d"] * 2, "piece": [0, 0]})
    assert len({name for name, _, _ in lm_score._blocks([batch])}) == 2


# 5. Personal data


def spans_by_rule(text):
    out = []

    def luhn(d):
        return sum((2 * int(c) - 9 * (2 * int(c) > 9)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0

    kinds = [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]
    for kind, pattern in kinds:
        for m in re.finditer(pattern, text):
            v, d = m.group(), re.sub("[^0-9]", "", m.group())
            if {"email": lambda: True, "ip": lambda: all(int(p) <= 255 for p in v.split(".")), "card": lambda: 13 <= len(d) <= 19 and luhn(d), "phone": lambda: 9 <= len(d) <= 15}[kind]():
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_base_spans_follow_the_patterns(spark, texts):
    r = random.Random(2)
    bits = ["a@b.c", "a.b@c-d.e.f_g@h.i", "@", "1.2.3.4", "256.1.1.1", "1.2.3.4.5.6.7.8", "001.02.3.0004", "4111 1111 1111 1111", "4111-1111-1111-1112", "12", "+1 (555) 123-4567", "+49 30", "+", "é", "\U0001f600", " ", "-", ".", "%", "x", "9", "00"]
    made = ["".join(r.choice(bits) for _ in range(r.randrange(1, 14))) for _ in range(400)]
    made += ["+1 555 123 4567 4111 1111 1111 1111", "a" * 3000 + "@", "1" * 5000]
    rows = [(k, t) for k, t in enumerate([*made, *list(texts.values())[:60]])]
    got = {x["doc_id"]: x for x in pii.personal_data(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    for k, t in rows:
        want = spans_by_rule(t)
        assert got[k]["base_sha256"] == hashlib.sha256(",".join(want).encode()).hexdigest(), t
        assert set(want) <= set(filter(None, got[k]["spans"].split(","))), t
        assert [got[k][f"n_{x}"] for x in pii.KINDS] == [sum(s.startswith(x + ":") for s in want) for x in pii.KINDS]


def test_added_spans(spark):
    rows = [(1, "please call 555 123 4567 today"), (2, "write to joe (at) mail (dot) com soon"), (3, "order 555 123 4567 shipped"), (4, "nothing here"), (5, "the host fe80:0:0:0:12:34:56:78 answers")]
    got = {r["doc_id"]: r["spans"] for r in pii.personal_data(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got[1].startswith("phone:12:") and got[2].startswith("email:9:") and got[4] == ""


def test_long_chains_and_many_spans(spark):
    """A chain of labels as long as the text, and spans beyond the blocks that places are summed in."""
    n = 3 * pii.RUN * 40
    rows = [(1, "a@b" + ".c" * 100_000), (2, "é joe@b.co " * n), (3, "call 555 123 4567 or +49 30 1234567; " * n)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r for r in pii.personal_data(d).collect()}
    assert got[1]["spans"] == "email:0:200003" and got[2]["n_email"] == n and got[2]["spans"].endswith(f"email:{11 * n - 9}:{11 * n - 1}")
    for k, t in rows:
        assert got[k]["base_sha256"] == hashlib.sha256(",".join(spans_by_rule(t)).encode()).hexdigest()
    made = got[3]["spans"].split(",")
    assert sum(x.startswith("phone") for x in made) == 2 * n == len(made)
    text = {r["doc_id"]: r["text"] for r in pii.redacted(d).collect()}
    assert text == {1: "[EMAIL]", 2: "é [EMAIL] " * n, 3: "call [PHONE] or [PHONE]; " * n}


def test_redaction_cuts_what_the_spans_say(spark, texts):
    r = random.Random(9)
    bits = ["a@b.c", "1.2.3.4", "+1 (555) 123-4567", "4111 1111 1111 1111", "call 555 123 4567", "é", "\U0001f600 ", " word ", "555", "."]
    rows = [(k, "".join(r.choice(bits) for _ in range(r.randrange(1, 900)))) for k in range(40)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    spans, text = ({x["doc_id"]: x[c] for x in f(d).collect()} for f, c in ((pii.personal_data, "spans"), (pii.redacted, "text")))
    for k, t in rows:
        found = sorted((int(a), int(b), pii.KINDS.index(kind)) for kind, a, b in (x.split(":") for x in filter(None, spans[k].split(","))))
        out, at = "", 0
        for a, b, kind in found:
            if a >= at:
                out += t[at:a] + f"[{pii.KINDS[kind].upper()}]"
            at = max(at, b)
        assert text[k] == out + t[at:]


def test_redaction(spark, odd):
    rows = spark.createDataFrame([(1, "a@b.co and a@b.co", "en", "s", 17), (2, None, "en", "s", 0)], DOCS)
    got = {r["doc_id"]: r for r in pii.redacted(rows).collect()}
    assert got[1]["text"] == "[EMAIL] and [EMAIL]" and got[1]["n_chars"] == 19 and got[2]["text"] is None
    out = pii.redacted(odd)
    assert out.columns == odd.columns and out.count() == odd.count()
    assert pii.personal_data(odd).count() == odd.count() and pii.personal_data(odd.limit(0)).count() == 0


# 6. Licenses


def test_license_join_equals_all_pairs(spark, texts):
    words = licenses.vocabulary()
    join = licenses.Join(words, np.random.default_rng(0).integers(0, 50, len(words)))
    r = random.Random(4)
    every = [w.decode() for w in words]
    made = [" ".join(r.choice([*every, "filler"]) for _ in range(r.randrange(200))) for _ in range(40)]
    for _, t in licenses.TEMPLATES:
        ws = t.split()
        made.append("some words before " * 5 + " ".join(ws[:-1] if r.random() < 0.5 else ws) + " and after")
    table_ = np.append(join.rank, -1)
    for t in made:
        ws = licenses.words_of(t)
        got = join.best(table_[[words.get(w, -1) for w in ws]] if ws else np.zeros(0, np.int64))
        want = {}
        for k, (_, template) in enumerate(licenses.TEMPLATES):
            s, span = set(licenses.words_of(template)), licenses.reach(len(licenses.words_of(template)))
            for b in range(len(ws)):
                shared = len(s & set(ws[b : b + span]))
                if shared >= math.ceil(0.9 * len(s) - 1e-9):
                    want[k] = max(want.get(k, 0), shared / len(s))
        assert got == want


@pytest.mark.parametrize("label", ["mit", "bsd", "isc"])
def test_full_licenses_are_found_at_any_offset(spark, label):
    """The longest template of each label, other words put in, after any number of words."""
    whole = max((t for name, t in licenses.TEMPLATES if name == label), key=len).split()
    spread = [w for k, x in enumerate(whole) for w in ([x, "other"] if k % 6 == 5 else [x])]
    rows = [(n, "filler " * n + " ".join(spread) + " filler" * 50) for n in range(60)]
    got = licenses.license_scan(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert len(got) == 60 and all(label in r["labels"].split(",") and r["score"] == 1 for r in got)


def test_license_scan_of_awkward_rows(spark, odd, none):
    got = licenses.license_scan(odd).collect()
    assert len(got) == odd.count() and all(r["labels"] == "" and r["score"] == 0 for r in got)
    assert licenses.license_scan(none).count() == 0


# 7. Toxicity


def test_toxicity_on_the_held_out_third(spark):
    sf = "/root/testdata/sf0.1"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    seen = toxicity.toxicity(d, d, labels).join(labels, "doc_id").where("held_out").toPandas()
    english = seen.merge(d.select("doc_id", "lang").toPandas(), on="doc_id").query("lang == 'en'")
    hit = english[english.predicted == 1]
    assert (hit.toxic == 1).mean() > 0.9 and (english[english.toxic == 1].predicted == 1).mean() > 0.85
    assert all((zlib.crc32(str(k).encode()) % 3 == 1) for k in seen.doc_id)


def test_no_frequent_word_is_left_out():
    texts = [f"common{k} words{k}" for k in range(4_000) for _ in range(toxicity.MIN_TEXTS)] + ["slur here"] * toxicity.MIN_TEXTS
    y = np.array([0] * (len(texts) - toxicity.MIN_TEXTS) + [1] * toxicity.MIN_TEXTS)
    got = toxicity._associations(texts, y)
    assert len(got.vocabulary) == 8_002 and got.word_table[got.vocabulary["slur"], 0] > 2


def test_toxicity_of_each_language_on_the_held_out_third(spark):
    sf = "/root/testdata/sf0.1"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    seen = toxicity.toxicity(d, d, labels).join(labels, "doc_id").where("held_out").join(d.select("doc_id", "lang"), "doc_id").toPandas()
    for lang, recall, precision in [("en", 0.9, 0.9), ("de", 0.85, 0.75), ("fr", 0.85, 0.85), ("es", 0.5, 0.5)]:
        own = seen[seen.lang == lang]
        assert own[own.toxic == 1].predicted.mean() > recall and own[own.predicted == 1].toxic.mean() > precision, lang


def test_toxicity_of_awkward_rows(spark, odd, none):
    labels = spark.createDataFrame([(k, 1, k % 2) for k in range(40)] + [(None, None, None), (3, 1, None)], "doc_id bigint, quality int, toxic int")
    known = spark.createDataFrame([(k, "fine words here" if k % 2 == 0 else "fine scum here") for k in range(40)], "doc_id bigint, text string")
    got = toxicity.toxicity(odd, known, labels).collect()
    assert len(got) == odd.count() and all(0 <= r["score"] <= 1 for r in got)
    assert toxicity.toxicity(none, known, labels).count() == 0
    assert toxicity.toxicity(odd, known, labels.limit(0)).agg(F.max("score")).first()[0] == 0
    assert toxicity.without_toxic(known, labels).count() < 40


def test_windows_cover_every_word():
    for n in range(0, 200):
        text, start, length = toxicity.windows_of(np.array([n]))
        covered = np.zeros(n, bool)
        for s, k in zip(start, length):
            covered[s : s + k] = True
        assert covered.all() and len(start) >= 1


# 8. Host rules


def test_repeat_windows_by_brute_force():
    r = random.Random(5)
    for _ in range(300):
        ws = [r.choice("abc") for _ in range(r.randrange(12))]
        grams = [tuple(ws[i : i + 3]) for i in range(len(ws) - 2)]
        cover = {p for i, g in enumerate(grams) if grams.count(g) > 1 for p in (i, i + 1, i + 2)}
        assert host_rules._covered_by_repeats([w.encode() for w in ws]) == len(cover)


def test_host_verdicts(spark, odd, none):
    good = " ".join(f"w{k}" for k in range(60))
    rows = [(k, "short", "en", "bad.host", 5) for k in range(60)] + [(100, good, "en", "bad.host", 1)] + [(200 + k, good, "en", "good.host", 1) for k in range(60)]
    got = {r["doc_id"]: r for r in host_rules.host_rules(spark.createDataFrame(rows, DOCS)).collect()}
    assert not got[100]["base_failed"] and not got[100]["kept"] and got[200]["kept"]
    assert host_rules.host_rules(odd).count() == odd.count() and host_rules.host_rules(none).count() == 0


def test_a_host_decides_its_documents(spark):
    """The same text, which fails a further rule only, and a clean one: each goes or stays by its host alone."""
    good, odd_one = " ".join(f"w{k}" for k in range(60)), " ".join(f"w{k}|" for k in range(60))
    counts = {"fine.host": (398, 1), "plain.host": (60, 20), "spam.host": (1, 120)}
    rows, k = [], 0
    for host, (fine, failing) in counts.items():
        for text, n in ((good, fine), (odd_one, failing)):
            for _ in range(n):
                rows.append((k, text, "en", host, 1))
                k += 1
    d = spark.createDataFrame(rows, DOCS)
    got = host_rules.host_rules(d).join(d.select("doc_id", "source", "text"), "doc_id")
    kept = {(r["source"], r["text"] == good): r["kept"] for r in got.collect()}
    assert not any(r["base_failed"] for r in got.collect())
    assert kept == {("fine.host", True): True, ("fine.host", False): True, ("plain.host", True): True, ("plain.host", False): False, ("spam.host", True): False, ("spam.host", False): False}


# 9. Mixing


def test_targets_by_resharing():
    def reshared(sizes):
        weights, fixed = {s: 1 + k % 3 for k, s in enumerate(sizes)}, {}
        total = sum(sizes.values())
        while True:
            rest, load = total - sum(fixed.values()), sum(w for s, w in weights.items() if s not in fixed)
            over = {s: 3 * sizes[s] for s in sizes if s not in fixed and rest * weights[s] / load > 3 * sizes[s]}
            if not over:
                return fixed | {s: rest * weights[s] / load for s in sizes if s not in fixed}
            fixed |= over

    con, r = duckdb.connect(), random.Random(6)
    sql = oracles.OP9[oracles.OP9.index("named AS") : oracles.OP9.index("aim AS")].rstrip().rstrip(",")
    for _ in range(40):
        sizes = {f"s{k:02}": r.choice([0, 1, 10, 1000, 5000]) + r.randrange(5) for k in range(r.randrange(1, 9))}
        rows = ", ".join(f"('{s}', {n}::BIGINT)" for s, n in sizes.items())
        got = dict(con.execute(f"WITH per(source, source_size) AS (VALUES {rows}), {sql} SELECT source, target FROM tgt").fetchall())
        assert all(math.isclose(got[s], t, rel_tol=1e-9, abs_tol=1e-6) for s, t in reshared(sizes).items())


def test_mixing_of_awkward_rows(spark, odd, none):
    got = mixing.mix(odd).toPandas()
    assert len(got) == odd.count() and (got.taken <= 3 * got["size"]).all() and got.taken.min() >= 0
    assert sorted(map(repr, mixing.mix(odd).collect())) == sorted(map(repr, mixing.mix(odd).collect()))
    assert mixing.mix(none).count() == 0
    whole = mixing.mixed_documents(odd.drop("size"))
    assert whole.agg(F.sum("taken")).first()[0] == got.taken.sum()


def test_quality_weights_the_sample(spark):
    """Of equal sources, clean and whole documents are taken sooner than short or symbol-laden ones."""
    clean, odd_one = "word " * 200, "wo#d ##|| " * 100
    rows = [(k, clean if k % 2 else odd_one, "en", f"s{k % 3}", 1) for k in range(3000)]
    got = mixing.mix(spark.createDataFrame(rows, DOCS)).where("target < source_size").toPandas()
    share = got[got.taken > 0].groupby(got.doc_id % 2).size() / got.groupby(got.doc_id % 2).size()
    assert share[1] > 1.5 * share[0]


# 10. SimHash


def test_fingerprints_and_components(spark, texts):
    d = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")
    got = {r["doc_id"]: r for r in simhash.near_duplicates(d).collect()}
    fps = {}
    for k, t in texts.items():
        ws = WORD.findall(lower(t))
        grams = [" ".join(ws[i : i + 4]) for i in range(len(ws) - 3)] or ([" ".join(ws)] if ws else [])
        hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        fps[k] = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))
        assert got[k]["fingerprint"] == f"{fps[k]:016x}"
    root = {k: k for k in fps}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    keys = sorted(fps)
    for i, a in enumerate(keys):
        for b in keys[:i]:
            if (fps[a] ^ fps[b]).bit_count() <= 4:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    assert {k: got[k]["component_id"] for k in keys} == {k: find(k) for k in keys}


def test_split_tiles_lose_no_link(spark, monkeypatch):
    r = np.random.default_rng(8)
    base = r.integers(0, 1 << 62, 6)
    fp = np.unique(np.concatenate([[b ^ (1 << int(i)) ^ (1 << int(j)) for i, j in r.integers(0, 62, (40, 2))] for b in base]).astype(np.int64))
    monkeypatch.setattr(simhash, "TILE_ROWS", 3)
    from levelset.operators.components import connected_components

    got = {x["vertex"]: x["component"] for x in connected_components(simhash.links(spark.createDataFrame([(int(x),) for x in fp], "fp bigint"))).collect()}
    near = np.bitwise_count(fp.view(np.uint64)[:, None] ^ fp.view(np.uint64)) <= 4
    label = np.arange(len(fp))
    while True:
        new = np.array([label[row].min() for row in near])
        if (new == label).all():
            break
        label = new
    assert all(got.get(int(x), int(x)) == int(fp[k]) for x, k in zip(fp, label))


def test_simhash_of_awkward_rows(spark, odd, none):
    got = simhash.near_duplicates(odd).collect()
    assert len(got) == odd.count()
    assert {r["fingerprint"] for r in got if r["doc_id"] in (1, 2, 3)} == {"0" * 16}
    assert simhash.near_duplicates(none).count() == 0
    kept = simhash.one_of_each(odd)
    assert kept.columns == odd.columns and sorted(r["doc_id"] or -1 for r in kept.collect()) == [-1, 1, 4, 5, 6]


def test_one_of_each_where_texts_share_an_id(spark):
    text = {c: " ".join(f"{c}{k}" for k in range(40)) for c in "abcd"}
    rows = [(5, text["a"]), (6, text["a"]), (5, text["b"]), (7, text["b"]), (1, text["c"]), (8, text["c"]), (8, text["d"]), (None, text["a"])]
    kept = simhash.one_of_each(spark.createDataFrame(rows, "doc_id bigint, text string"))
    assert sorted(tuple(r) for r in kept.where("doc_id is not null").collect()) == [(1, text["c"]), (5, text["a"]), (5, text["b"]), (8, text["d"])]
    assert kept.where("doc_id is null").count() == 1
