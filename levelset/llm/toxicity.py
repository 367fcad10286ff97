"""Toxicity: a bidirectional gated recurrent network with attention pooling, in numpy.

Words enter by two views: a trained vector for words of the training vocabulary,
and, for every word, the mean of its hashed character-trigram vectors with the
two strongest associations among its trigrams.
Overlapping windows over the whole text are scored; a text's logit is its
highest window's, calibrated to a probability.

Training is multiple-instance: a text is toxic through its worst window, so each
epoch a toxic text gives its highest window as a positive and a clean text its
highest and one more window as negatives. It runs once per process on the
driver over a bounded, documented sample of labelled rows (``TRAIN_PER_CLASS``),
never on rows of the held-out third.

Defined results. Null and empty texts: the score of an empty window. Rows that
repeat get equal scores. Without any labelled toxic or clean row every score is
0. An empty table gives an empty result. Labels that repeat count once, toxic if
any says so; null labels are none. Further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.llm.common import append_text, give_back, per_text, table, unused

#: Bound of the training sample: so many texts of each class, by smallest hash of doc_id.
TRAIN_PER_CLASS = 1_200
WINDOW, STRIDE = 32, 16
HIDDEN, WORD_DIM, CHAR_DIM, ATTENTION = 8, 8, 8, 8
TRIGRAMS, MIN_TEXTS = 8_192, 3
EPOCHS, BATCH, RATE, SEED, THRESHOLD = 8, 128, 0.01, 7, 0.7
STRIP = ".,;:!?\"'()[]{}<>*#$%&|-_/\\"


def words_of(text: str) -> list[str]:
    """Lower-cased words without the marks around them (never empty: a word of marks stays)."""
    return [w.strip(STRIP) or w for w in text.lower().split()]


class Inputs:
    """Vectors of words: rows of a vocabulary table and a hashed character-trigram table."""

    def __init__(self, vocabulary: dict[str, int], word_table: np.ndarray, char_table: np.ndarray):
        self.vocabulary, self.word_table, self.char_table = vocabulary, word_table, char_table

    def trigrams(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Buckets of all trigrams of the words (with edge marks), and where each word's begin."""
        codes = np.frombuffer(("\x02" + "\x03\x02".join(words) + "\x03").encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        n = np.fromiter(map(len, words), np.int64, len(words))
        begin = np.concatenate(([0], np.cumsum(n + 2)[:-1]))
        mixed = codes[:-2] * np.uint64(0x9E3779B1) + codes[1:-1] * np.uint64(0x85EBCA77) + codes[2:] * np.uint64(0xC2B2AE3D)
        bucket = ((mixed ^ (mixed >> np.uint64(15))) * np.uint64(0x27D4EB2F) >> np.uint64(7)) % np.uint64(len(self.char_table))
        inside = np.repeat(begin, n) + (np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n))
        return bucket.astype(np.int64)[inside], np.concatenate(([0], np.cumsum(n)[:-1]))

    def vectors(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(vocabulary rows, input vectors) of distinct non-empty words; row 0 is the unknown word."""
        get = self.vocabulary.get
        rows = np.fromiter((get(w, 0) for w in words), np.int64, len(words))
        bucket, begin = self.trigrams(words)
        n = np.diff(np.append(begin, len(bucket)))
        each = self.char_table[bucket]
        chars = np.add.reduceat(each, begin, axis=0) / n[:, None].astype(np.float32)
        strong = each[:, 0]
        most = np.maximum.reduceat(strong, begin)
        below = np.where(strong >= np.repeat(most, n), -9, strong)  # the next one among those that are less
        pair = np.maximum(np.maximum.reduceat(below, begin), -3)
        return rows, np.concatenate([self.word_table[rows], chars, most[:, None], pair[:, None]], axis=1)


def windows_of(counts: np.ndarray, window: int = WINDOW, stride: int = STRIDE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, start, length) of all windows over texts with so many words: every word lies in one at least."""
    per = np.maximum(1, -(-np.maximum(counts - window, 0) // stride) + 1)
    text = np.repeat(np.arange(len(counts)), per)
    k = np.arange(int(per.sum())) - np.repeat(np.cumsum(per) - per, per)
    start = k * stride
    return text, start, np.minimum(window, counts[text] - start)


def _sigmoid(x):
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Net:
    """Weights and the forward and backward passes, over windows of input rows."""

    def __init__(self, dim: int, seed: int = SEED):
        r = np.random.default_rng(seed)
        f = lambda *s: (r.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.p = {"v": f(ATTENTION), "A": f(2 * HIDDEN, ATTENTION), "o": f(2 * HIDDEN), "c": np.zeros(1, np.float32)}
        for d in "fb":
            self.p |= {f"W{d}": f(dim, 3 * HIDDEN), f"B{d}": np.zeros(3 * HIDDEN, np.float32), f"U{d}": f(HIDDEN, 2 * HIDDEN), f"N{d}": f(HIDDEN, HIDDEN)}

    def gates(self, x: np.ndarray) -> list[np.ndarray]:
        """Input parts of all gates per distinct word, with a last row of zeros for padding."""
        pad = np.zeros((1, 3 * HIDDEN), np.float32)
        return [np.concatenate([x @ self.p[f"W{d}"] + self.p[f"B{d}"], pad]) for d in "fb"]

    def forward(self, gates: list[np.ndarray], at: np.ndarray, mask: np.ndarray, keep: bool = False):
        """Logits of windows ``at`` (rows into gates) and, for training, what the backward pass needs."""
        n, length = at.shape
        states = np.zeros((length, n, 2 * HIDDEN), np.float32)
        tape: dict = {"f": [], "b": []}
        for k, d in enumerate("fb"):
            h = np.zeros((n, HIDDEN), np.float32)
            both = np.concatenate([self.p[f"U{d}"], self.p[f"N{d}"]], axis=1)
            for t in range(length) if d == "f" else range(length - 1, -1, -1):
                m = mask[:, t, None]
                x = gates[k][at[:, t]]
                hu = h @ both
                zr = _sigmoid(x[:, : 2 * HIDDEN] + hu[:, : 2 * HIDDEN])
                z, r = zr[:, :HIDDEN], zr[:, HIDDEN:]
                c = np.tanh(x[:, 2 * HIDDEN :] + r * hu[:, 2 * HIDDEN :])
                step = c + z * (h - c)
                if keep:
                    tape[d].append((t, h, z, r, c, hu[:, 2 * HIDDEN :]))
                h = h + m * (step - h)
                states[t, :, k * HIDDEN : (k + 1) * HIDDEN] = h
        a = np.tanh(states @ self.p["A"])
        s = a @ self.p["v"] + np.where(mask.T > 0, 0, -1e9).astype(np.float32)
        s = np.exp(s - s.max(axis=0)) * mask.T
        s /= np.maximum(s.sum(axis=0), 1e-9)
        pooled = np.einsum("ln,lnh->nh", s, states)
        logit = pooled @ self.p["o"] + self.p["c"][0]
        return (logit, (states, a, s, pooled, tape)) if keep else logit

    def backward(self, gates, at, mask, x, dlogit, kept) -> tuple[dict, np.ndarray]:
        """Gradients of the weights, and of the input vectors of the distinct words."""
        states, a, s, pooled, tape = kept
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        g["o"], g["c"] = pooled.T @ dlogit, dlogit.sum(keepdims=True)
        dpool = dlogit[:, None] * self.p["o"]
        dstates = s[:, :, None] * dpool
        ds = np.einsum("nh,lnh->ln", dpool, states)
        ds = s * (ds - (s * ds).sum(axis=0))
        da = ds[:, :, None] * self.p["v"] * (1 - a * a)
        g["v"] = np.einsum("ln,lna->a", ds, a)
        g["A"] = np.einsum("lnh,lna->ha", states, da)
        dstates = dstates + da @ self.p["A"].T
        dx = np.zeros_like(x)
        for k, d in enumerate("fb"):
            dgate = np.zeros_like(gates[k])
            dh = np.zeros((len(at), HIDDEN), np.float32)
            for t, h, z, r, c, hn in reversed(tape[d]):
                m = mask[:, t, None]
                dh = dh + dstates[t, :, k * HIDDEN : (k + 1) * HIDDEN]
                step = dh * m
                dz = step * (h - c) * z * (1 - z)
                dc = step * (1 - z) * (1 - c * c)
                dr = dc * hn * r * (1 - r)
                dn = dc * r
                zr = np.concatenate([dz, dr], axis=1)
                g[f"U{d}"] += h.T @ zr
                g[f"N{d}"] += h.T @ dn
                np.add.at(dgate, at[:, t], np.concatenate([zr, dc], axis=1) * m)
                dh = dh * (1 - m) + step * z + dn @ self.p[f"N{d}"].T + zr @ self.p[f"U{d}"].T
            dgate = dgate[:-1]
            g[f"W{d}"], g[f"B{d}"] = x.T @ dgate, dgate.sum(axis=0)
            dx += dgate @ self.p[f"W{d}"].T
        return g, dx


class Model:
    """A trained network with its inputs and calibration: texts in, probabilities out."""

    def __init__(self, inputs: Inputs, net: Net, slope: float = 1.0, shift: float = 0.0):
        self.inputs, self.net, self.slope, self.shift = inputs, net, slope, shift

    def windows(self, texts: list[str]):
        """Distinct words' gates, and (text, rows, mask) of all windows of the texts."""
        place: dict[str, int] = {}
        put = place.setdefault
        ids, counts = [], []
        for t in texts:
            ws = words_of(t)
            counts.append(len(ws))
            ids += [put(w, len(place)) for w in ws]
        ids, counts = np.asarray(ids, np.int64), np.asarray(counts, np.int64)
        words = list(place) or ["\x04"]
        rows, x = self.inputs.vectors(words)
        text, start, length = windows_of(counts)
        first = (np.cumsum(counts) - counts)[text] + start
        at = first[:, None] + np.arange(WINDOW)
        mask = np.arange(WINDOW) < length[:, None]
        at = np.where(mask, np.append(ids, 0)[np.minimum(at, len(ids))], len(words))
        return rows, x, text, at, mask.astype(np.float32)

    def logits(self, texts: list[str]) -> np.ndarray:
        """The highest window logit of each text."""
        _, x, text, at, mask = self.windows(texts)
        gates = self.net.gates(x)
        part = [self.net.forward(gates, at[i : i + 1024], mask[i : i + 1024]) for i in range(0, len(at), 1024)]
        return np.maximum.reduceat(np.concatenate(part), np.searchsorted(text, np.arange(len(texts))))

    def scores(self, texts: list[str]) -> np.ndarray:
        return (_sigmoid(self.slope * self.logits(texts) + self.shift)).astype(np.float64) if texts else np.zeros(0)


def _associations(texts: list[str], y: np.ndarray) -> Inputs:
    """Tables whose first column is the shrunk log-odds of toxic texts given a word or trigram; the rest is small noise."""
    r = np.random.default_rng(SEED)
    seen: dict[str, list[int]] = {}
    for k, t in enumerate(texts):
        for w in set(words_of(t)):
            seen.setdefault(w, []).append(k)
    n1 = max(1, int(y.sum()))
    n0 = max(1, len(y) - n1)
    frequent = sorted((w for w, v in seen.items() if len(v) >= MIN_TEXTS), key=lambda w: (-len(seen[w]), w))
    word_table = (0.1 * r.standard_normal((len(frequent) + 1, WORD_DIM))).astype(np.float32)
    word_table[0] = 0
    for i, w in enumerate(frequent):
        ones = int(y[seen[w]].sum())
        word_table[i + 1, 0] = np.log((ones + 2.0) / (n1 + 4)) - np.log((len(seen[w]) - ones + 2.0) / (n0 + 4))
    char_table = (0.3 * r.standard_normal((TRIGRAMS, CHAR_DIM))).astype(np.float32)
    inputs = Inputs({w: i + 1 for i, w in enumerate(frequent)}, word_table, char_table)
    counts = np.zeros((2, TRIGRAMS))
    for t, label in zip(texts, y):
        if ws := list(set(words_of(t))):
            counts[int(label)] += np.bincount(np.unique(inputs.trigrams(ws)[0]), minlength=TRIGRAMS)
    char_table[:, 0] = np.log((counts[1] + 4) / (n1 + 8)) - np.log((counts[0] + 4) / (n0 + 8))
    return inputs


def train(texts: list[str], labels: list[int], rate: float | None = None, seed: int = SEED) -> Model:
    """A model fitted to labelled texts; the same texts give the same model. ``rate``: share of toxic texts where it will be used."""
    y = np.asarray(labels, np.float32)
    inputs = _associations(texts, y)
    model = Model(inputs, Net(WORD_DIM + CHAR_DIM + 2, seed))
    net, r = model.net, np.random.default_rng(seed)
    rows, x, text, at, mask = model.windows(texts)
    first = np.searchsorted(text, np.arange(len(texts)))
    per = np.diff(np.append(first, len(text)))
    # Before the first pass a window's rank is the largest association among its words.
    rank = np.append(np.maximum(x[:, 0], x[:, -2]), -9)[at].max(axis=1)
    moments = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in net.p.items()}
    table_m = [np.zeros_like(inputs.word_table), np.zeros_like(inputs.word_table)]
    step = 0
    balance = np.where(y > 0, len(y) / max(1.0, 2 * y.sum()), len(y) / max(1.0, 2 * (len(y) - y.sum())))
    for epoch in range(EPOCHS):
        top = np.array([f + int(np.argmax(rank[f : f + n])) for f, n in zip(first, per)])
        other = first + (r.random(len(first)) * per).astype(np.int64)  # of clean texts: one more window
        clean = np.flatnonzero(y == 0)
        chosen = np.concatenate([top, other[clean]])
        r.shuffle(chosen)
        for i in range(0, len(chosen), BATCH):
            w = chosen[i : i + BATCH]
            seen, marks, about, goal = at[w], mask[w], text[w], y[text[w]]
            # Runs of one word of a clean text, which whole windows may consist of.
            runs = w[goal == 0][: BATCH // 8]
            one = at[runs, 0]
            seen = np.concatenate([seen, np.repeat(one[:, None], WINDOW, axis=1)])
            marks = np.concatenate([marks, np.ones((len(runs), WINDOW), np.float32)])
            about, goal = np.concatenate([about, text[runs]]), np.concatenate([goal, np.zeros(len(runs), np.float32)])
            used, local = np.unique(seen, return_inverse=True)
            used = used[used < len(x)]
            local = local.reshape(len(seen), WINDOW)
            xb = np.concatenate([inputs.word_table[rows[used]], x[used, WORD_DIM:]], axis=1)
            gates = net.gates(xb)
            logit, kept = net.forward(gates, local, marks, keep=True)
            d = ((_sigmoid(logit) - goal) * balance[about] / len(w)).astype(np.float32)
            g, dx = net.backward(gates, local, marks, xb, d, kept)
            step += 1
            pace = RATE * (1 - 0.8 * epoch / EPOCHS) * np.sqrt(1 - 0.999**step) / (1 - 0.9**step)
            for k, v in net.p.items():
                m1, m2 = moments[k]
                grad = g[k] + 1e-4 * v
                m1 += 0.1 * (grad - m1)
                m2 += 0.001 * (grad * grad - m2)
                v -= (pace * m1 / (np.sqrt(m2) + 1e-8)).astype(np.float32)
            dt = np.zeros_like(inputs.word_table)
            np.add.at(dt, rows[used], dx[:, :WORD_DIM])
            dt[0] = 0
            table_m[0] += 0.1 * (dt - table_m[0])
            table_m[1] += 0.001 * (dt * dt - table_m[1])
            inputs.word_table -= (0.3 * pace * table_m[0] / (np.sqrt(table_m[1]) + 1e-8)).astype(np.float32)
        x = np.concatenate([inputs.word_table[rows], x[:, WORD_DIM:]], axis=1)
        gates = net.gates(x)
        rank = np.concatenate([net.forward(gates, at[i : i + 1024], mask[i : i + 1024]) for i in range(0, len(at), 1024)])
    best = np.maximum.reduceat(rank, first)
    model.slope, model.shift = _calibrated(best, y)
    if rate is not None:  # the sample's classes are dealt evenly, those in use are not
        own = y.mean()
        model.shift += float(np.log(rate / (1 - rate)) - np.log(own / (1 - own)))
    return model


def _calibrated(logit: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Logistic calibration of text logits: slope and shift by damped Newton steps, with smoothed targets."""
    n1, n0 = y.sum(), len(y) - y.sum()
    t = np.where(y > 0, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    w = np.array([1.0, 0.0])
    z = np.stack([logit.astype(np.float64), np.ones(len(logit))], axis=1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        grad = z.T @ (p - t) + 1e-3 * w
        h = (z * (p * (1 - p))[:, None]).T @ z + 1e-3 * np.eye(2)
        w = w - 0.7 * np.linalg.solve(h, grad)
    return float(w[0]), float(w[1])


def held_out(doc_id):
    """The third of ids that training must not see."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def training_sample(docs: DataFrame, labels: DataFrame, per_class: int = TRAIN_PER_CLASS) -> tuple[list[str], list[int], float]:
    """At most ``per_class`` labelled texts of each class outside the held-out third, by hash of doc_id, and the toxic share of all those."""
    wanted = labels.where("toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic")).where(~held_out(F.col("doc_id")))
    order = [F.md5(F.col("doc_id").cast("string").cast("binary")), F.col("doc_id")]
    ids = [wanted.where(F.col("toxic") == c).orderBy(*order).limit(per_class) for c in (0, 1)]
    chosen = ids[0].unionByName(ids[1])  # 2 * per_class rows at most, so it may be broadcast
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").where("text is not null")
    found = {}
    for r in rows.groupBy("doc_id", "toxic").agg(F.min("text").alias("text")).collect():
        found[r["doc_id"]] = (r["text"], int(r["toxic"]))
    pairs = [found[k] for k in sorted(found)]
    share = wanted.agg((F.count(F.when(F.col("toxic") == 1, 1)) + 1) / (F.count("*") + 2)).first()[0]
    return [p[0] for p in pairs], [p[1] for p in pairs], round(float(share), 6)


_models: dict[str, Model] = {}


def _fitted(texts: list[str], labels: list[int], rate: float) -> Model:
    """The model of these texts, fitted once per process; it is known by their digest, so that no text is kept."""
    digest = xxhash.xxh3_128(repr((labels, rate)).encode())
    for t in texts:
        digest.update(t.encode("utf-8", "surrogatepass") + b"\0")
    key = digest.hexdigest()
    if key not in _models:
        _models[key] = train(texts, labels, rate)
        give_back()
    return _models[key]


def toxicity(docs: DataFrame, labelled: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``; the model learns from ``labelled`` texts."""
    texts, y, rate = training_sample(labelled, labels)
    model = _fitted(texts, y, rate) if 0 < sum(y) < len(y) else None

    def work(keys, texts):
        return {"doc_id": keys, "score": model.scores(texts) if model else np.zeros(len(texts))}

    kind = dict(docs.dtypes)["doc_id"]
    rows = per_text(docs, work, f"doc_id {kind}, score double")
    return rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Rows of ``docs`` below the threshold, by a model fitted to the labelled ones among them; no row moves."""
    texts, y, rate = training_sample(docs, labels)
    if not 0 < sum(y) < len(y):
        return docs
    model = _fitted(texts, y, rate)
    score = unused(docs, "_toxic_score")
    return append_text(docs, model.scores, score, "double").where(F.col(score) < THRESHOLD).drop(score)


def op7_toxicity(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return toxicity(docs, docs, table(spark, sf_dir, "labels"))
