"""Main text of web pages by a recurrent block labeller.

A page becomes a sequence of leaf blocks: runs of text between block-level tags,
each with the hashed tags, classes and ids of its ancestors, hashed words, and a
few figures. A bidirectional LSTM in numpy reads the whole sequence and labels
every block, so each decision sees the document on both sides. The labels that
train it come with pages that this module invents (``invented_page``): random
words in many layouts, where it is known which blocks are the article's. It is
trained on the driver, from a fixed seed, and its weights, of fixed size, are
broadcast.

Results are defined for every input: null or empty html gives empty text; a page
without tags is one block; unclosed and misnested tags close as browsers do for
paragraphs and inline tags; equal rows give equal results; other columns are
not read.
"""

from __future__ import annotations

import functools
import html
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HIDDEN = frozenset("script style template noscript iframe object svg math head".split())
RAW = frozenset("script style".split())
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|\Z)|([^<]+|<)", re.S)
NAMED = re.compile(r"""(?:^|\s)(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)
PART = re.compile(r"[A-Za-z]+")

PATHS, WORDS = 1024, 512
PATH_DIM, WORD_DIM, FIGURES, HIDDEN_DIM = 16, 6, 6, 16
END = {k: re.compile(rf"</{k}\s*(?:>|\Z)|</{k}[\s/][^>]*(?:>|\Z)|\Z", re.I) for k in RAW}


def _bucket(text: str, size: int) -> int:
    return zlib.crc32(text.encode("utf-8", "surrogatepass")) % size


@functools.lru_cache(1 << 16)
def _word(text: str) -> int:
    return _bucket(text, WORDS)


class Block:
    __slots__ = ("path", "text", "linked", "tag")

    def __init__(self, path, text, linked, tag):
        self.path, self.text, self.linked, self.tag = path, text, linked, tag


def _names(tag: str, attributes: str, cache: dict) -> tuple[int, ...]:
    key = (tag, attributes)
    if key not in cache:
        names = [f"t:{tag}"]
        for m in NAMED.finditer(attributes):
            value = m[2] or m[3] or m[4] or ""
            names += [f"n:{p.lower()}" for p in PART.findall(value)]
        if len(cache) > 20_000:
            cache.clear()
        cache[key] = tuple(_bucket(n, PATHS) for n in names)
    return cache[key]


def leaf_blocks(page: str, cache: dict | None = None) -> list[Block]:
    """Leaf blocks in page order; text inside has its references decoded and its white space made single."""
    cache = {} if cache is None else cache
    stack: list[tuple[str, tuple[int, ...]]] = []
    path: dict[int, int] = {}  # names of all open tags, each once however deep they nest
    out: list[Block] = []
    parts: list[str] = []
    linked = hidden = 0
    in_link = 0

    def close_block():
        nonlocal linked
        if parts:
            text = " ".join(html.unescape("".join(parts)).split())
            parts.clear()
            if text:
                out.append(Block(list(path), text, min(1.0, linked / max(1, len(text))), stack[-1][0] if stack else ""))
        linked = 0

    def push(tag, names):
        stack.append((tag, names))
        for n in names:
            path[n] = path.get(n, 0) + 1

    def pop():
        nonlocal hidden, in_link
        tag, names = stack.pop()
        for n in names:
            path[n] -= 1
            if not path[n]:
                del path[n]
        hidden -= tag in HIDDEN
        in_link -= tag == "a"

    at, n = 0, len(page)
    while at < n:
        m = TOKEN.match(page, at)
        if m is None:  # a tag whose quotes never close: taken up to its first bracket
            end = page.find(">", at)
            at = n if end < 0 else end + 1
            continue
        at = m.end()
        if m[4] is not None:
            if not hidden:
                parts.append(m[4])
                if in_link:
                    linked += len(m[4])
            continue
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:
            if tag in INLINE:
                for k in range(len(stack) - 1, -1, -1):
                    if stack[k][0] == tag:
                        while len(stack) > k:
                            pop()
                        break
                    if stack[k][0] not in INLINE:
                        break
                continue
            depth = next((k for k in range(len(stack) - 1, -1, -1) if stack[k][0] == tag), None)
            close_block()
            if depth is not None:
                while len(stack) > depth:
                    pop()
            continue
        if tag in VOID:
            if tag in ("br", "hr"):
                close_block()
            continue
        if tag in INLINE:
            if not m[3].endswith("/"):
                push(tag, _names(tag, m[3], cache))
                in_link += tag == "a"
            continue
        close_block()
        while stack and (stack[-1][0] in INLINE or stack[-1][0] == "p" or (tag == "li" and stack[-1][0] == "li") or (tag in ("dt", "dd") and stack[-1][0] in ("dt", "dd"))):
            pop()
        if tag == "body":
            while any(t == "head" for t, _ in stack):
                pop()
        push(tag, _names(tag, m[3], cache))
        hidden += tag in HIDDEN
        if tag in RAW:
            end = END[tag].search(page, at)
            at = end.end()
            pop()
    close_block()
    return out


def encode(blocks: list[Block]):
    """Per block: bag of path buckets, bag of word buckets, figures."""
    paths, words, figures = [], [], np.zeros((len(blocks), FIGURES), np.float32)
    for k, b in enumerate(blocks):
        w = b.text.split(" ")
        paths.append(b.path or [_bucket("t:", PATHS)])
        words.append([_word(x) if len(x) < 64 else _bucket(x, WORDS) for x in {x.strip(".,:;!?()") for x in b.text.lower().split(" ")}])
        count = len(w)
        figures[k] = np.log1p(count) / 4, b.linked, float(b.text[-1] in ".!?…。"), min(1.0, b.text.count(",") / count * 5), np.log1p(len(b.text) / count) / 3, np.log1p(k) / 5
    return paths, words, figures


class Weights:
    NAMES = ("path", "word", "fx", "fh", "fb", "bx", "bh", "bb", "out", "bias")

    def __init__(self, seed: int = 7):
        r = np.random.default_rng(seed)
        d, h = PATH_DIM + WORD_DIM + FIGURES, HIDDEN_DIM
        g = lambda *s: (r.standard_normal(s) / np.sqrt(s[0] if len(s) > 1 else 1)).astype(np.float32)
        self.path, self.word = g(PATHS, PATH_DIM) * 3, g(WORDS, WORD_DIM) * 2
        self.fx, self.fh, self.fb, self.bx, self.bh, self.bb = g(d, 4 * h), g(h, 4 * h), np.zeros(4 * h, np.float32), g(d, 4 * h), g(h, 4 * h), np.zeros(4 * h, np.float32)
        self.fb[h : 2 * h] = self.bb[h : 2 * h] = 1.0  # remember at first
        self.out, self.bias = g(2 * h, 1)[:, 0], np.zeros(1, np.float32)


def _bag(table: np.ndarray, bags: list[list[int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    size = np.array([len(b) for b in bags])
    flat = np.concatenate([np.asarray(b, np.int64) for b in bags])
    owner = np.repeat(np.arange(len(bags)), size)
    scale = 1 / np.sqrt(size)
    return np.add.reduceat(table[flat], np.concatenate([[0], np.cumsum(size)[:-1]])) * scale[:, None].astype(np.float32), flat, owner, scale


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def _lstm(x: np.ndarray, mask: np.ndarray, wx, wh, b, keep: bool):
    """x: (T, B, D). Hidden states; with ``keep``, what the way back needs."""
    t, n, _ = x.shape
    h = np.zeros((n, HIDDEN_DIM), np.float32)
    c = np.zeros_like(h)
    pre, out, tape, k = x @ wx + b, np.zeros((t, n, HIDDEN_DIM), np.float32), [], HIDDEN_DIM
    for s in range(t):
        z = pre[s] + h @ wh
        g = _sigmoid(z[:, : 3 * k])
        i, f, o, u = g[:, :k], g[:, k : 2 * k], g[:, 2 * k :], np.tanh(z[:, 3 * k :])
        m = mask[s][:, None]
        c_new = (f * c + i * u) * m
        th = np.tanh(c_new)
        if keep:
            tape.append((h, c, i, f, o, u, th, m))
        h, c = o * th * m, c_new
        out[s] = h
    return out, tape


def _lstm_back(x, tape, dout, wx, wh):
    k = HIDDEN_DIM
    dh, dc = np.zeros_like(dout[0]), np.zeros_like(dout[0])
    dz_all = np.zeros((*dout.shape[:2], 4 * k), np.float32)
    gh = np.zeros_like(wh)
    for s in range(len(tape) - 1, -1, -1):
        h, c, i, f, o, u, th, m = tape[s]
        d = (dout[s] + dh) * m
        dcs = (d * o * (1 - th * th) + dc) * m
        dz = np.concatenate([dcs * u * i * (1 - i), dcs * c * f * (1 - f), d * th * o * (1 - o), dcs * i * (1 - u * u)], 1)
        dz_all[s] = dz
        gh += h.T @ dz
        dh, dc = dz @ wh.T, dcs * f
    flat = dz_all.reshape(-1, 4 * k)
    return x.reshape(-1, x.shape[2]).T @ flat, gh, flat.sum(0), dz_all @ wx.T


def _inputs(w: Weights, pages):
    """Padded inputs of some pages: (T, B, D), mask, and the bags for learning."""
    lengths = [len(p[0]) for p in pages]
    paths, words = sum((p[0] for p in pages), []), sum((p[1] for p in pages), [])
    a, b = _bag(w.path, paths), _bag(w.word, words)
    rows = np.concatenate([a[0], b[0], np.concatenate([p[2] for p in pages])], 1)
    t = max(lengths)
    x, mask = np.zeros((t, len(pages), rows.shape[1]), np.float32), np.zeros((t, len(pages)), np.float32)
    step, page = np.concatenate([np.arange(n) for n in lengths]), np.repeat(np.arange(len(pages)), lengths)
    x[step, page], mask[step, page] = rows, 1
    return x, mask, step, page, a, b


def logits(w: Weights, pages, keep: bool = False):
    x, mask, step, page, a, b = _inputs(w, pages)
    f, f_tape = _lstm(x, mask, w.fx, w.fh, w.fb, keep)
    r, r_tape = _lstm(x[::-1], mask[::-1], w.bx, w.bh, w.bb, keep)
    both = np.concatenate([f, r[::-1]], 2)
    z = (both @ w.out + w.bias[0])[step, page]
    return (z, x, step, page, a, b, f_tape, r_tape, both) if keep else z


def gradient(w: Weights, pages, labels: np.ndarray):
    """(loss, gradients by name) of mean cross-entropy over blocks."""
    z, x, step, page, a, b, f_tape, r_tape, both = logits(w, pages, True)
    p = _sigmoid(z)
    loss = float(-(np.log(np.where(labels, p, 1 - p) + 1e-7)).mean())
    d = np.zeros(x.shape[:2], np.float32)
    d[step, page] = (p - labels) / len(labels)
    db = d[:, :, None] * w.out
    fx, fh, fb, dx = _lstm_back(x, f_tape, db[:, :, :HIDDEN_DIM], w.fx, w.fh)
    bx, bh, bb, dr = _lstm_back(x[::-1], r_tape, db[::-1, :, HIDDEN_DIM:], w.bx, w.bh)
    rows = (dx + dr[::-1])[step, page]
    g = {"fx": fx, "fh": fh, "fb": fb, "bx": bx, "bh": bh, "bb": bb, "out": np.einsum("tb,tbk->k", d, both), "bias": np.array([d.sum()], np.float32)}
    for name, (_, flat, owner, scale), part in (("path", a, rows[:, :PATH_DIM]), ("word", b, rows[:, PATH_DIM : PATH_DIM + WORD_DIM])):
        g[name] = np.zeros_like(getattr(w, name))
        np.add.at(g[name], flat, (part * scale[:, None].astype(np.float32))[owner])
    return loss, g


def invented_page(r: np.random.Generator) -> tuple[str, list[bool]]:
    """A page of random words in a random layout, and for each leaf block whether it is the article's."""
    letters = "abcdefghijklmnoprstuvwäéñ"
    word = lambda: "".join(r.choice(list(letters), r.integers(1, 10)))
    pick = lambda *x: x[r.integers(len(x))]
    junk = pick("", "", "", "***", "$$$") if r.random() < 0.3 else ""
    out, labels = [], []

    def text(n, cue=()):
        w = [word() + junk for _ in range(n)] if r.random() < 0.95 else [word()] * n
        for c in cue:
            if r.random() < 0.5:
                w[r.integers(len(w))] = c
        if r.random() < 0.7:
            w[-1] += "."
        return " ".join(w)

    def block(tag, n, good, attributes="", cue=()):
        inner = text(n, cue)
        if r.random() < 0.15:
            inner = f"<b>{inner}</b>" if r.random() < 0.5 else f"{inner} <a href='/{word()}'>{word()}</a>"
        close = f"</{tag}>" if tag != "p" or r.random() < 0.8 else ""
        out.append(f"<{tag}{attributes}>{inner}{close}")
        labels.append(good)

    def name(*names):
        kind = pick("class", "class", "id")
        return f' {kind}="{pick(*names)}{pick("", "", "-" + word(), " " + word())}"'

    def menu():
        tag, attributes = pick(("nav", ""), ("nav", name("menu", "nav", "main-nav")), ("div", name("menu", "nav", "navbar", "navigation", "breadcrumb", "toc")), ("ul", name("menu", "nav")))
        out.append(f"<{tag}{attributes}>" + ("<ul>" if tag != "ul" else ""))
        for _ in range(r.integers(2, 9)):
            item = text(r.integers(1, 3))
            out.append(f'<li><a href="/{word()}">{item}</a></li>' if r.random() < 0.9 else f"<li>{item}</li>")
            labels.append(False)
        out.append(("</ul>" if tag != "ul" else "") + f"</{tag}>")

    def aside():
        tag, attributes, cue = pick(
            ("div", name("ad", "ads", "advert", "advertisement", "sponsored", "promo", "banner"), ("sponsored", "buy", "sale")), ("aside", "", ("related",)), ("aside", name("sidebar", "related", "widget"), ("related", "popular")),
            ("div", name("sidebar", "side", "widget", "related", "share", "social"), ("share", "popular")), ("div", name("cookie", "cookie-notice", "notice", "consent", "newsletter", "popup", "modal", "alert", "banner"), ("cookies", "accept", "subscribe")), ("section", name("related", "newsletter", "promo", "sidebar"), ("more",)),
        )
        out.append(f"<{tag}{attributes}>")
        for _ in range(r.integers(1, 4)):
            if r.random() < 0.35:
                out.append(text(r.integers(1, 25), cue))
                labels.append(False)
                out.append("<br>")
            else:
                block(pick("p", "p", "div", "h3", "h4"), r.integers(1, 30) if r.random() < 0.9 else r.integers(30, 160), False, cue=cue)
        out.append(f"</{tag}>")

    def form():
        out.append(f"<form{pick('', name('search', 'login', 'signup'))}>")
        block(pick("p", "div", "h3", "fieldset"), r.integers(1, 8), False, cue=("search", "email", "name"))
        out.append(f"<button>{text(1)}</button></form>")
        labels.append(False)

    def comments():
        tag = pick("section", "div", "ol")
        out.append(f"<{tag}{name('comments', 'comment-list', 'responses', 'discussion', 'reader-comments', 'replies')}>")
        for _ in range(r.integers(1, 6)):
            out.append(f"<div{name('comment', 'reply', 'response')}>")
            block(pick("p", "p", "div"), r.integers(2, 60) if r.random() < 0.9 else r.integers(60, 160), False, cue=("thanks", "agree"))
            out.append("</div>")
        out.append(f"</{tag}>")

    def edge(tag, names):
        out.append(f"<{tag}>" if r.random() < 0.6 else f"<div{name(*names)}>")
        tag = "div" if not out[-1].startswith(f"<{tag}") else tag
        for _ in range(r.integers(1, 4)):
            if r.random() < 0.5:
                out.append(pick("&copy; ", "") + text(r.integers(1, 12), ("copyright", "rights", "contact")) + "<br>")
                labels.append(False)
            else:
                block(pick("p", "div", "h2", "h1"), r.integers(1, 12), False)
        out.append(f"</{tag}>")

    def article():
        holder = pick(("article", ""), ("article", ""), ("article", name("post", "story", "entry")), ("main", ""), ("main><article", ""), ("div", name("content", "article", "post", "entry-content", "main", "story", "text", "body-text")), ("section", name("article", "content", "post")), ("", ""))
        tags = holder[0].split("><") if holder[0] else []
        for k, t in enumerate(tags):
            out.append(f"<{t}{holder[1] if k == len(tags) - 1 else ''}>")
        if r.random() < 0.8:
            block(pick("h1", "h1", "h2"), r.integers(1, 12), True)
        some = r.integers(1, 14)
        for k in range(some):
            u = r.random()
            if u < 0.05:
                aside()
            elif u < 0.07:
                form()
            elif u < 0.75 or k == 0:
                n = int(np.exp(r.uniform(0, 5)))
                if r.random() < 0.12:
                    out.append("<p><b>" + text(n) + "<br>")
                    labels.append(True)
                else:
                    block("p", n, True)
            elif u < 0.82:
                block(pick("h2", "h3", "h4"), r.integers(1, 8), True)
            elif u < 0.9:
                out.append("<ul>")
                for _ in range(r.integers(1, 5)):
                    block("li", r.integers(1, 20), True)
                out.append("</ul>")
            else:
                block(pick("blockquote", "pre", "div", "figcaption", "td"), r.integers(1, 40), True)
        if r.random() < 0.15:
            comments()
        for t in reversed(tags):
            out.append(f"</{t}>")

    if r.random() < 0.02:
        return text(r.integers(1, 200)), [True]
    deep = r.integers(1, 60) if r.random() < 0.15 else 0
    out.append("".join(f"<div{name(word(), word(), 'page', 'wrapper')}>" for _ in range(deep)))
    for p, part in ((0.4, lambda: edge("header", ("header", "masthead", "top"))), (0.75, menu), (0.5, aside), (0.15, form), (1, article), (0.35, comments), (0.35, aside), (0.1, form), (0.15, menu), (0.8, lambda: edge("footer", ("footer", "bottom", "copyright", "legal")))):
        if r.random() < p:
            part()
    return "<!DOCTYPE html><html><head><title>x</title></head><body>" + "".join(out) + "</div>" * deep + "</body></html>", labels


def train(pages: int = 1600, epochs: int = 5, batch: int = 40, seed: int = 11, rate: float = 0.01) -> Weights:
    """Weights from invented pages, by Adam; the same on every machine up to rounding."""
    r = np.random.default_rng(seed)
    data = []
    for _ in range(pages):
        page, labels = invented_page(r)
        found = leaf_blocks(page)
        if found and len(found) == len(labels):
            data.append((encode(found), np.array(labels, np.float32)))
    w, m, v, t = Weights(), {}, {}, 0
    for e in range(epochs):
        order = r.permutation(len(data))
        order = order[np.argsort([len(data[i][1]) + r.random() * 6 for i in order])]
        cuts = [order[i : i + batch] for i in range(0, len(order), batch)]
        for k in r.permutation(len(cuts)):
            _, g = gradient(w, [data[i][0] for i in cuts[k]], np.concatenate([data[i][1] for i in cuts[k]]))
            t += 1
            for name in Weights.NAMES:
                m[name] = 0.9 * m.get(name, 0) + 0.1 * g[name]
                v[name] = 0.99 * v.get(name, 0) + 0.01 * g[name] ** 2
                step = rate * (1 - e / epochs) * (m[name] / (1 - 0.9**t)) / (np.sqrt(v[name] / (1 - 0.99**t)) + 1e-7)
                setattr(w, name, (getattr(w, name) - step).astype(np.float32))
    return w


_TRAINED: list[Weights] = []


def trained() -> Weights:
    if not _TRAINED:
        _TRAINED.append(train())
    return _TRAINED[0]


def main_texts(pages: list[str | None], w: Weights, cache: dict | None = None, together: int = 64) -> list[str]:
    """Main text of each page; pages of like length are labelled together."""
    found = [leaf_blocks(p, cache) if p else [] for p in pages]
    out = [""] * len(pages)
    order = sorted((i for i in range(len(pages)) if found[i]), key=lambda i: len(found[i]))
    at = 0
    while at < len(order):
        longest = len(found[order[min(at + together, len(order)) - 1]])
        some = order[at : at + max(1, min(together, 200_000 // max(1, longest)))]
        at += len(some)
        z = logits(w, [encode(found[i]) for i in some])
        k = 0
        for i in some:
            n = len(found[i])
            out[i] = " ".join(b.text for b, good in zip(found[i], z[k : k + n] >= 0) if good)
            k += n
    return out


OUT = "page_id long, url string, text string, n_chars long"
_OUT = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])


def extract_main_text(pages: DataFrame, weights: Weights | None = None) -> DataFrame:
    """page_id, url, text, n_chars of every row."""
    shared = pages.sparkSession.sparkContext.broadcast(weights or trained())

    def run(batches):
        cache: dict = {}
        for b in batches:
            for i in range(0, b.num_rows, 256):
                part = b.slice(i, 256)
                texts = main_texts(part.column(2).to_pylist(), shared.value, cache)
                yield pa.record_batch([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], schema=_OUT)

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(run, OUT)
