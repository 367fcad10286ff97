"""Main text of web pages by a recurrent block labeller.

A page becomes the sequence of its leaf blocks. Every block is described by its
tag path (with class and id words), its hashed words and a few counts; a
bidirectional long short-term memory, in numpy, reads the whole sequence and
labels each block main text or not with context from all of the page. What HTML
itself calls navigation, footer, aside or no text at all is never main text.

The network is trained once per process on generated pages of many layouts
(``generated_page``), which state each block's label.

Defined results. Null, empty or textless html: an empty text. A page of which no
block is labelled main text gives an empty text. Rows that repeat give rows
each. An empty table gives an empty result. Further columns are ignored.
"""

from __future__ import annotations

import html as _html
import random
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from levelset.llm.common import memo, table, text_steps

#: Elements of raw text: never text of the page, up to the closing tag or the end of the page.
RAW = ("script", "style", "textarea", "title")
#: Elements whose content is never text of the page either (form controls, replaced and inactive content); one that is
#: never closed hides nothing. Formulas are text.
SILENT = frozenset(("noscript", "template", "iframe", "svg", "object", "select", "button", "canvas", "video", "audio"))
#: Those of them that a slash before the end of the tag closes.
FOREIGN = frozenset(("svg",))
#: Elements that end a block.
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
#: An opened element first closes an open one of these, down to the element named.
CLOSES = {"p": ("p",), "li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr",), "td": ("td", "th"), "th": ("td", "th")}
HEADINGS = ("h1", "h2", "h3", "h4", "h5", "h6")
#: Blocks under these are never main text.
NEVER = frozenset(("nav", "footer", "aside", "menu", "dialog"))
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(" + "|".join(RAW) + r")(?=[\s/>])(?:[^>\"']++|\"[^\"]*\"|'[^']*')*+>.*?(?:</\1\s*>|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']++|\"[^\"]*\"|'[^']*')*+)>|<[!?/][^>]*>", re.S | re.I)
NAMES = re.compile(r"\b(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
PART = re.compile(r"[A-Za-z]+")

PATHS, WORDS, EMBED, HIDDEN, COUNTS = 512, 512, 12, 12, 10
#: Innermost elements that a path names (and the outermost of NEVER); deeper nesting only loses names in between.
DEPTH = 32
#: Blocks that are embedded at once, and places of the padded sequences that run at once (a longer page runs alone).
ROWS, CELLS = 20_000, 100_000
EPOCHS, RATE, SEED, PAGES = 8, 0.01, 11, 420


def _hidden(tags: list) -> dict[int, int]:
    """Place of the closing tag of each silent element, by the place of its opening one."""
    close: dict[int, int] = {}
    opened: dict[str, list[int]] = {}
    for k, m in enumerate(tags):
        tag = m.group(3)
        if tag and (tag := tag.lower()) in SILENT:
            if not m.group(2):
                if not (tag in FOREIGN and m.group(4).endswith("/")):
                    opened.setdefault(tag, []).append(k)
            elif opened.get(tag):
                close[opened[tag].pop()] = k
    return close


def blocks_of(source: str) -> list[tuple[str, tuple, float]]:
    """(text, path, share of linked characters) of each leaf block with text; a path is (tag, words of class and id) pairs."""
    out: list = []
    stack: list[tuple[str, tuple]] = []
    never: list[tuple[str, tuple]] = []  # those of the stack that hide their text
    opened: dict[str, int] = {}
    path: tuple | None = None
    parts: list[str] = []
    linked = total = 0
    in_link = 0

    def end():
        nonlocal parts, linked, total, path
        if parts:
            text = " ".join(_html.unescape("".join(parts)).split())
            if text:
                if path is None:
                    path = tuple(stack) if len(stack) <= DEPTH else (*never[:1], *stack[-DEPTH:])
                out.append((text, path, linked / max(1, total)))
        parts, linked, total = [], 0, 0

    def pop():
        tag = stack.pop()[0]
        opened[tag] -= 1
        if tag in NEVER:
            never.pop()

    def text(piece: str):
        nonlocal linked, total
        if piece:
            parts.append(piece)
            n = len(piece.strip())
            total += n
            linked += n if in_link else 0

    at, until = 0, -1
    tags = list(TOKEN.finditer(source))
    close = _hidden(tags)
    for k, m in enumerate(tags):
        if k > until:
            text(source[at : m.start()])
        at = m.end()
        if k <= until:
            continue
        until = close.get(k, -1)
        tag = m.group(3)
        if tag is None:
            continue
        tag, closing = tag.lower(), bool(m.group(2))
        if tag == "a":
            in_link = max(0, in_link + (-1 if closing else 1))
        elif tag == "br":
            parts.append("\n")
        elif tag in BLOCK:
            end()
            in_link = 0
            path = None
            if closing:
                if opened.get(tag):
                    while stack[-1][0] != tag:
                        pop()
                    pop()
            else:
                closed = CLOSES.get(tag) or ("p",)
                if stack and (stack[-1][0] in closed or stack[-1][0] in HEADINGS and tag in HEADINGS):
                    pop()
                if tag != "hr":
                    words = tuple(w.lower() for x in NAMES.findall(m.group(4)) for w in PART.findall(" ".join(x))) if m.group(4) else ()
                    stack.append((tag, words))
                    opened[tag] = opened.get(tag, 0) + 1
                    if tag in NEVER:
                        never.append(stack[-1])
    text(source[at:])
    end()
    return out



def _hash(word: str, n: int) -> int:
    return zlib.crc32(word.encode("utf-8", "surrogatepass")) % n


class Features:
    """Path, word and count features of blocks, one row per block; paths and words as the places that are not zero."""

    def __init__(self, pages: list[list]):
        counts: list = []
        word_at: list[int] = []
        n_words: list[int] = []
        path_at: list[int] = []
        n_paths: list[int] = []
        known: dict = {}
        seen: dict[str, int] = {}
        for blocks in pages:
            n = len(blocks)
            for k, (text, path, linked) in enumerate(blocks):
                if path not in known:
                    names = [f"{t}" for t, _ in path] + [f".{w}" for _, ws in path for w in ws] + [f"last:{path[-1][0]}" if path else "last:"] + [f"last.{w}" for w in (path[-1][1] if path else ())]
                    tags = [t for t, _ in path]
                    known[path] = sorted({_hash(x, PATHS) for x in names}), (1.0 if tags[-1:] == ["p"] else 0.0, 1.0 if "article" in tags or "main" in tags else 0.0, 1.0 if tags and tags[-1] in HEADINGS else 0.0)
                at, flags = known[path]
                path_at += at
                n_paths.append(len(at))
                words = text.split()
                for w in words:
                    b = seen.get(w)
                    if b is None:
                        b = seen[w] = _hash(w.strip(".,:;!?()").lower(), WORDS)
                    word_at.append(b)
                n_words.append(len(words))
                counts += (np.log1p(len(words)), linked, text.count(".") / max(1, len(words)), len(text) / max(1, len(words)) / 10, k / max(1, n), min(n, 100) / 100, *flags, 1.0 if text[-1:] in ".!?\"'" else 0.0)
        rows = len(n_words)
        self.counts = np.asarray(counts, np.float32).reshape(rows, COUNTS)
        self.path_at, self.path_end = np.asarray(path_at, np.int64), np.cumsum(n_paths, dtype=np.int64)
        flat, times = np.unique(np.repeat(np.arange(rows), n_words) * WORDS + np.asarray(word_at, np.int64), return_counts=True)
        of, self.word_at = np.divmod(flat, WORDS)
        value = np.log1p(times).astype(np.float32)
        norm = np.sqrt(np.bincount(of, value * value, minlength=rows)).astype(np.float32)
        self.value = value / np.maximum(1, norm)[of]
        self.word_end = np.searchsorted(of, np.arange(rows), side="right")

    def __len__(self) -> int:
        return len(self.counts)

    def sums(self, first: int, last: int, paths: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sums of the rows ``paths`` and weighted ``words`` that each block of a range has; every block has a path name and a word."""
        a, b = (int(e[first - 1]) if first else 0 for e in (self.path_end, self.word_end))
        to_p, to_w = int(self.path_end[last - 1]), int(self.word_end[last - 1])
        starts = lambda end, at: np.concatenate(([0], end[first : last - 1] - at))
        p = np.add.reduceat(paths[self.path_at[a:to_p]], starts(self.path_end, a), axis=0)
        w = np.add.reduceat(words[self.word_at[b:to_w]] * self.value[b:to_w, None], starts(self.word_end, b), axis=0)
        return p, w

    def dense(self) -> tuple[np.ndarray, np.ndarray]:
        """The path and word rows in full, for training."""
        p, w = np.zeros((len(self), PATHS), np.float32), np.zeros((len(self), WORDS), np.float32)
        row = lambda end: np.repeat(np.arange(len(self)), np.diff(end, prepend=0))
        p[row(self.path_end), self.path_at] = 1
        w[row(self.word_end), self.word_at] = self.value
        return p, w


def _sigmoid(x):
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Labeller:
    """The network: embeddings of the features, two directions of memory cells, a label per block."""

    def __init__(self, seed: int = SEED):
        r = np.random.default_rng(seed)
        f = lambda *s: (r.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        dim = 2 * EMBED + COUNTS
        self.p = {"P": 4 * f(PATHS, EMBED), "W": f(WORDS, EMBED), "o": f(2 * HIDDEN + dim), "c": np.zeros(1, np.float32)}
        for d in "fb":
            self.p |= {f"X{d}": f(dim, 4 * HIDDEN), f"H{d}": f(HIDDEN, 4 * HIDDEN), f"B{d}": np.zeros(4 * HIDDEN, np.float32)}

    def inputs(self, features: Features) -> np.ndarray:
        out = np.empty((len(features), 2 * EMBED + COUNTS), np.float32)
        for first in range(0, len(features), ROWS):
            last = min(first + ROWS, len(features))
            p, w = features.sums(first, last, self.p["P"], self.p["W"])
            out[first:last] = np.concatenate([np.tanh(p), np.tanh(w), features.counts[first:last]], axis=1)
        return out

    def run(self, x: np.ndarray, mask: np.ndarray, keep: bool = False):
        """Logits of (pages, blocks) sequences ``x``; with ``keep`` also the tape for ``back``."""
        n, length, _ = x.shape
        states, tape = np.zeros((n, length, 2 * HIDDEN), np.float32), {"f": [], "b": []}
        for k, d in enumerate("fb"):
            h, c = np.zeros((n, HIDDEN), np.float32), np.zeros((n, HIDDEN), np.float32)
            gates = x @ self.p[f"X{d}"] + self.p[f"B{d}"]
            for t in range(length) if d == "f" else range(length - 1, -1, -1):
                g = gates[:, t] + h @ self.p[f"H{d}"]
                s = _sigmoid(g[:, : 3 * HIDDEN])
                i, f, o, u = s[:, :HIDDEN], s[:, HIDDEN : 2 * HIDDEN], s[:, 2 * HIDDEN :], np.tanh(g[:, 3 * HIDDEN :])
                m = mask[:, t, None]
                c2 = f * c + i * u
                tc = np.tanh(c2)
                if keep:
                    tape[d].append((t, h, c, i, f, o, u, tc))
                h, c = h + m * (o * tc - h), c + m * (c2 - c)
                states[:, t, k * HIDDEN : (k + 1) * HIDDEN] = h
        every = np.concatenate([states, x], axis=2)
        logit = every @ self.p["o"] + self.p["c"][0]
        return (logit, (every, tape)) if keep else logit

    def back(self, x, mask, d_logit, kept) -> tuple[dict, np.ndarray]:
        every, tape = kept
        g = {"o": np.einsum("nt,nth->h", d_logit, every), "c": d_logit.sum(keepdims=True).reshape(1)}
        d_every = d_logit[:, :, None] * self.p["o"]
        dx = d_every[:, :, 2 * HIDDEN :].copy()
        for k, d in enumerate("fb"):
            dh, dc = np.zeros((len(x), HIDDEN), np.float32), np.zeros((len(x), HIDDEN), np.float32)
            d_gates = np.zeros((*x.shape[:2], 4 * HIDDEN), np.float32)
            g[f"H{d}"] = np.zeros_like(self.p[f"H{d}"])
            for t, h, c, i, f, o, u, tc in reversed(tape[d]):
                m = mask[:, t, None]
                dh = dh + d_every[:, t, k * HIDDEN : (k + 1) * HIDDEN]
                own = dh * m
                d_cell = own * o * (1 - tc * tc) + dc * m
                part = np.concatenate([d_cell * u * i * (1 - i), d_cell * c * f * (1 - f), own * tc * o * (1 - o), d_cell * i * (1 - u * u)], axis=1)
                d_gates[:, t] = part
                g[f"H{d}"] += h.T @ part
                dh = dh * (1 - m) + part @ self.p[f"H{d}"].T
                dc = dc * (1 - m) + d_cell * f
            g[f"X{d}"] = np.einsum("nti,ntg->ig", x, d_gates)
            g[f"B{d}"] = d_gates.sum(axis=(0, 1))
            dx += d_gates @ self.p[f"X{d}"].T
        return g, dx

    def logits(self, pages: list[list]) -> list[np.ndarray]:
        """Logits of the blocks of each page; pages of like length run together."""
        x = self.inputs(Features(pages))
        n = np.array([len(b) for b in pages])
        first = np.cumsum(n) - n
        out: list = [None] * len(pages)
        order = np.argsort(n, kind="stable")
        i = 0
        while i < len(order):
            many = 1
            while many < 64 and i + many < len(order) and (many + 1) * n[order[i + many]] <= CELLS:
                many += 1
            some = order[i : i + many]
            i += many
            length = int(n[some].max())
            if not length:
                for k in some:
                    out[k] = np.zeros(0, np.float32)
                continue
            at = first[some][:, None] + np.arange(length)
            mask = np.arange(length) < n[some][:, None]
            got = self.run(x[np.where(mask, at, 0)], mask.astype(np.float32))
            for k, row in zip(some, got):
                out[k] = row[: n[k]]
        return out


def generated_page(r: random.Random) -> tuple[str, list[int]]:
    """A page of a random layout, and for each of its leaf blocks whether it is main text."""
    syllables = ("an er in th on re st ment tion que la der sch ung lo ra mi do ka be no ve si tu po").split()
    word = lambda: "".join(r.choice(syllables) for _ in range(r.randint(1, 4)))
    words = lambda a, b: " ".join(word() for _ in range(r.randint(a, b)))
    sentence = lambda: words(3, 16).capitalize() + r.choice([".", ".", ".", "!", "?", ""])
    out: list[str] = []
    labels: list[int] = []

    def add(tag: str, inner: str, label: int, names: str = "", closed: bool = True):
        out.append(f"<{tag}" + (f' class="{names}"' if names else "") + f">{inner}" + (f"</{tag}>" if closed else ""))
        labels.append(label)

    def opened(tag: str, names: str = "", ident: bool = False):
        out.append(f"<{tag}" + (f' {"id" if ident else "class"}="{names}"' if names else "") + ">")

    def menu():
        tag, names = r.choice([("nav", ""), ("nav", "menu"), ("div", "navbar"), ("div", "main-menu"), ("ul", "nav"), ("div", "breadcrumb"), ("div", "tabs")])
        opened(tag, names)
        opened("ul")
        for _ in range(r.randint(2, 9)):
            add("li", f'<a href="/{word()}">{r.choice([words(1, 2), words(1, 3), "Home", "About", "Contact", "Login"])}</a>', 0)
        out.append(f"</ul></{tag}>")

    def header():
        tag, names = r.choice([("header", ""), ("header", "site-header"), ("div", "header"), ("div", "masthead"), ("div", "top-bar")])
        opened(tag, names)
        if r.random() < 0.7:
            add(r.choice(["h1", "div", "p", "h2"]), words(1, 4), 0, r.choice(["", "logo", "site-title", "brand"]))
        if r.random() < 0.5:
            add(r.choice(["p", "div"]), words(3, 9), 0, r.choice(["", "tagline", "slogan"]))
        if r.random() < 0.4:
            menu()
        out.append(f"</{tag}>")

    def advert():
        tag, names = r.choice([("div", "ad"), ("div", "ads"), ("div", "advert"), ("div", "sponsored"), ("section", "promo"), ("div", "banner-ad"), ("aside", "ad"), ("p", "ad"), ("div", "advertisement")])
        if r.random() < 0.6:
            add(tag, r.choice([sentence(), words(3, 12), "Advertisement"]), 0, names)
        else:
            opened(tag, names)
            for _ in range(r.randint(1, 3)):
                add(r.choice(["p", "div", "h4"]), r.choice([sentence(), f'<a href="/x">{words(2, 6)}</a>']), 0)
            out.append(f"</{tag}>")

    def notice():
        tag, names = r.choice([("div", "notice"), ("div", "cookie"), ("div", "cookie-banner"), ("div", "alert"), ("section", "newsletter"), ("div", "consent"), ("p", "notice"), ("div", "warning"), ("div", "popup"), ("div", "subscribe")])
        add(tag, r.choice([sentence() + " " + sentence(), "We use cookies. " + sentence(), "Subscribe " + words(2, 8)]), 0, names)

    def form():
        opened("form", r.choice(["", "search", "login", "signup"]))
        for _ in range(r.randint(1, 3)):
            add(r.choice(["p", "div", "li"]), f'{words(1, 4)} <input name="{word()}">', 0)
        out.append("</form>")

    def sidebar():
        tag, names = r.choice([("aside", ""), ("div", "sidebar"), ("div", "related"), ("section", "widget"), ("div", "recommended"), ("aside", "sidebar"), ("div", "trending"), ("div", "right-column"), ("section", "more-stories")])
        opened(tag, names, r.random() < 0.3)
        add(r.choice(["h3", "h4", "h2"]), words(1, 4), 0)
        for _ in range(r.randint(1, 6)):
            add(r.choice(["li", "p", "div"]), r.choice([f'<a href="/{word()}">{words(2, 8)}</a>', sentence(), sentence() + " " + sentence()]), 0)
        out.append(f"</{tag}>")

    def share():
        add(r.choice(["div", "ul", "p"]), r.choice(["Share", words(1, 3)]), 0, r.choice(["share", "social", "tags", "byline", "meta"]))

    def comments():
        tag, names = r.choice([("section", "comments"), ("div", "comments"), ("div", "discussion"), ("div", "replies"), ("ol", "comment-list"), ("section", "responses")])
        opened(tag, names, r.random() < 0.5)
        if r.random() < 0.7:
            add(r.choice(["h2", "h3"]), r.choice(["Comments", words(1, 3)]), 0)
        for _ in range(r.randint(1, 7)):
            inner, cls = r.choice([("div", "comment"), ("li", "comment"), ("article", "comment"), ("div", "reply"), ("div", "post-comment")])
            opened(inner, cls)
            if r.random() < 0.5:
                add(r.choice(["p", "div", "h4"]), words(1, 3), 0, r.choice(["author", "user", ""]))
            for _ in range(r.randint(1, 2)):
                add("p", " ".join(sentence() for _ in range(r.randint(1, 4))), 0)
            out.append(f"</{inner}>")
        out.append(f"</{tag}>")

    def footer():
        tag, names = r.choice([("footer", ""), ("footer", "site-footer"), ("div", "footer"), ("div", "copyright"), ("div", "bottom")])
        opened(tag, names)
        for _ in range(r.randint(1, 4)):
            add(r.choice(["p", "div", "li"]), r.choice(["&copy; " + words(1, 4) + " &middot; " + sentence(), f'<a href="/p">{words(1, 3)}</a>', sentence()]), 0)
        out.append(f"</{tag}>")

    def article():
        tag, names = r.choice([("article", ""), ("article", ""), ("article", "post"), ("main", ""), ("div", "content"), ("div", "article-body"), ("div", "post"), ("div", "entry-content"), ("div", "story"), ("section", "main"), ("div", "")])
        opened(tag, names, r.random() < 0.3)
        if r.random() < 0.85:
            add("h1", words(2, 9).capitalize(), 1)
        if r.random() < 0.2:
            share()
        for _ in range(r.choice([1, 1, 2, 3, 5, 8, 12])):
            u = r.random()
            if u < 0.68:
                text = " ".join(sentence() for _ in range(r.choice([1, 1, 2, 4, 6])))
                text = re.sub(r"(\w+) (\w+)", r'\1 <a href="/y">\2</a>', text, count=1) if r.random() < 0.2 else text
                add("p", ("<b>" if r.random() < 0.1 else "") + text + ("<br>" if r.random() < 0.1 else ""), 1, closed=r.random() < 0.85)
            elif u < 0.76:
                add(r.choice(["h2", "h3"]), words(1, 6).capitalize(), 1)
            elif u < 0.83:
                opened(list_ := r.choice(["ul", "ol"]))
                for _ in range(r.randint(2, 5)):
                    add("li", words(2, 12), 1)
                out.append(f"</{list_}>")
            elif u < 0.88:
                add(r.choice(["blockquote", "pre", "figcaption", "div"]), sentence(), 1)
            elif u < 0.91:
                opened("table")
                for _ in range(r.randint(1, 3)):
                    opened("tr")
                    for _ in range(2):
                        add("td", words(1, 3), 1)
                    out.append("</tr>")
                out.append("</table>")
            elif u < 0.95:
                advert()
            elif u < 0.97:
                notice()
            else:
                sidebar()
        if r.random() < 0.15:
            comments()
        out.append(f"</{tag}>")

    out.append("<!DOCTYPE html><html><head><title>" + words(2, 6) + "</title><style>p{margin:0}</style></head><body>")
    wrapper = r.choice(["", "", "page", "container", "wrapper"])
    if wrapper:
        opened("div", wrapper)
    for make, chance in ((notice, 0.25), (header, 0.6), (menu, 0.8), (advert, 0.5), (form, 0.2), (sidebar, 0.25)):
        if r.random() < chance:
            make()
    article()
    for make, chance in ((share, 0.2), (sidebar, 0.35), (comments, 0.4), (advert, 0.2), (form, 0.2), (notice, 0.2), (footer, 0.85)):
        if r.random() < chance:
            make()
    out.append(r.choice(["</body></html>", "", "</div></body></html>" if wrapper else ""]))
    return "".join(out), labels


@memo
def trained(pages: int = PAGES, epochs: int = EPOCHS, seed: int = SEED) -> Labeller:
    """A network fitted to generated pages; the same arguments give the same network."""
    r = random.Random(seed)
    shown = []
    while len(shown) < pages:
        source, labels = generated_page(r)
        blocks = blocks_of(source)
        if len(blocks) == len(labels) and blocks:
            shown.append((blocks, np.asarray(labels, np.float32)))
    net, order = Labeller(seed), np.random.default_rng(seed)
    moments = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in net.p.items()}
    step = 0
    shown.sort(key=lambda s: len(s[0]))
    batches = [shown[i : i + 24] for i in range(0, len(shown), 24)]
    for epoch in range(epochs):
        for k in order.permutation(len(batches)):
            some = batches[k]
            features = Features([b for b, _ in some])
            n = np.array([len(b) for b, _ in some])
            first, length = np.cumsum(n) - n, int(n.max())
            mask = (np.arange(length) < n[:, None]).astype(np.float32)
            at = np.where(mask > 0, first[:, None] + np.arange(length), 0)
            rows = net.inputs(features)
            x = rows[at] * mask[:, :, None]
            y = np.zeros(mask.shape, np.float32)
            for j, (_, labels) in enumerate(some):
                y[j, : len(labels)] = labels
            logit, kept = net.run(x, mask, keep=True)
            d = (_sigmoid(logit) - y) * mask / mask.sum()
            g, dx = net.back(x, mask, d.astype(np.float32), kept)
            d_rows = np.zeros_like(rows)
            np.add.at(d_rows, at.ravel(), (dx * mask[:, :, None]).reshape(-1, rows.shape[1]))
            inner = 1 - rows[:, : 2 * EMBED] ** 2
            paths, words = features.dense()
            g["P"] = paths.T @ (d_rows[:, :EMBED] * inner[:, :EMBED])
            g["W"] = words.T @ (d_rows[:, EMBED : 2 * EMBED] * inner[:, EMBED:])
            step += 1
            pace = RATE * (1 - 0.7 * epoch / epochs) * np.sqrt(1 - 0.999**step) / (1 - 0.9**step)
            for name, v in net.p.items():
                m1, m2 = moments[name]
                grad = g[name] + 1e-4 * v
                m1 += 0.1 * (grad - m1)
                m2 += 0.001 * (grad * grad - m2)
                v -= (pace * m1 / (np.sqrt(m2) + 1e-8)).astype(np.float32)
    return net


def main_texts(net: Labeller, sources: list[str]) -> list[str]:
    pages = [blocks_of(s) for s in sources]
    out = []
    for blocks, logit in zip(pages, net.logits(pages)):
        out.append("\n\n".join(text for (text, path, _), v in zip(blocks, logit) if v > 0 and not any(t in NEVER for t, _ in path)))
    return out


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars for every row of ``pages``."""
    net = trained()
    kind = dict(pages.dtypes)["page_id"]
    schema = f"page_id {kind}, url string, text string, n_chars long"
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    arrow = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches):
        for batch in batches:
            for step in text_steps(batch, "html"):
                texts = main_texts(net, [h or "" for h in step.column(2).to_pylist()])
                yield pa.RecordBatch.from_arrays([step.column(0).cast(arrow.field(0).type), step.column(1).cast(pa.string()), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], schema=arrow)

    return pages.select("page_id", F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(run, schema)


def op1_main_text(spark, sf_dir):
    return main_text(table(spark, sf_dir, "pages"))
