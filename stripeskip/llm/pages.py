"""Main text of web pages: a linear-chain conditional random field over the leaf blocks of the page.

A block is the text between two borders of block elements. Its features are its ancestors' tags, the words of their classes, ids and roles,
and shapes of its text; neighbours are tied by transition weights. The field is trained on labelled pages, by maximum likelihood, and
decoded by Viterbi's algorithm. The labelled pages are written by ``labelled_page`` in many layouts, so that no page of the table is a training page.
"""

from __future__ import annotations

import html
import random
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame

from .common import map_rows

#: HTML elements by their role.
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data dfn del em font i img ins kbd label mark math meter output picture q rp rt ruby s samp small source span strike strong sub sup svg time tt u var wbr nobr br input".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HIDDEN = frozenset("script style template noscript head title iframe object svg math canvas audio video select datalist".split())
RAW = frozenset("script style textarea title iframe noscript xmp".split())
#: Elements whose start ends an open paragraph, and elements that end one of their own kind.
ENDS_P = frozenset("address article aside blockquote details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
ENDS_OWN = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "p": {"p"}, "thead": {"tr", "td", "th"}, "tbody": {"thead", "tr", "td", "th"}}
SCOPE = frozenset("ul ol dl table".split())
_TAG = re.compile(r"(/?)([a-zA-Z][^\s/>]*)")
_STOP = re.compile(r"[>\"']")
_NAMES = re.compile(r"(?:^|\s)(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", re.I)
_PART = re.compile(r"[a-z]+")


class Node:
    """An open element. Ancestors are shared, so that a page costs time and memory by its elements and not by their depth; ``fresh``: what it adds to the features of its ancestors."""

    __slots__ = ("parent", "tag", "fresh", "main", "score")

    def __init__(self, parent: Node | None, tag: str, fresh: tuple[str, ...]):
        self.parent, self.tag, self.fresh, self.score = parent, tag, fresh, None
        self.main = tag in ("article", "main") or (parent is not None and parent.main)


class Block:
    __slots__ = ("text", "node", "linked")

    def __init__(self, text: str, node: Node | None, linked: int):
        self.text, self.node, self.linked = text, node, linked


def marks(page: str, skip: list[int]) -> Iterator[tuple[int, int, str, bool, str]]:
    """(start, end, name, whether it closes, attributes) of tags in order, and of comments and the like with an empty name, whose attributes are text to keep.

    A tag ends at the first > outside quotes; at the first one of all where a quote stays open. A < that no > follows is text. Each search either moves
    on or is known not to be worth trying again, so the time is in proportion to the page. ``skip``: who reads may put in a place to go on from.
    """
    at, n, last = 0, len(page), page.rfind(">")
    gone: set[str] = set()  # what the rest of the page has no more of

    def find(what: str, start: int) -> int:
        if what in gone:
            return -1
        found = page.find(what, start)
        if found < 0:
            gone.add(what)
        return found

    while (start := page.find("<", max(at, skip[0]))) >= 0:
        if page.startswith("<!--", start):
            end = find("-->", start + 4)
            at = n if end < 0 else end + 3
            yield start, at, "", False, ""
        elif start > last:
            return
        elif page.startswith("<![CDATA[", start) and (end := find("]]>", start)) >= 0:
            at = end + 3
            yield start, at, "", False, page[start + 9 : end]
        elif page[start + 1 : start + 2] in ("!", "?") and start + 1 < n:
            at = page.index(">", start) + 1
            yield start, at, "", False, ""
        elif m := _TAG.match(page, start + 1):
            to = m.end()
            while (stop := _STOP.search(page, to)) and stop[0] != ">":
                to = find(stop[0], stop.end()) + 1
                if not to:
                    stop = None
                    break
            end = stop.start() if stop else page.find(">", m.end())
            at = end + 1
            yield start, at, m[2].lower(), bool(m[1]), page[m.end() : end]
        else:
            at = start + 1
            yield start, at, "", False, "<"


def blocks(page: str | None) -> list[Block]:
    """Leaf blocks with text, in page order; character references decoded, white space turned into single blanks."""
    if not page:
        return []
    out: list[Block] = []
    nodes: list[Node] = []  # open block and hidden elements
    places: dict[str, list[int]] = {}  # of each tag among them
    held: dict[str, int] = {}  # how many open elements add a feature
    added: list[list[str]] = []
    buffer: list[str] = []
    linked = links = hidden = 0

    def flush() -> None:
        nonlocal linked
        text = " ".join(html.unescape("".join(buffer)).split())
        if text:
            out.append(Block(text, nodes[-1] if nodes else None, linked))
        buffer.clear()
        linked = 0

    def open_(tag: str, words: list[str]) -> None:
        nonlocal hidden
        every = [f"in={tag}"]
        for w in words:
            every += [f"name={w}", f"root={w[:5]}"] if len(w) > 4 else [f"name={w}"]
        fresh = tuple(dict.fromkeys(f for f in every if not held.get(f)))
        for f in every:
            held[f] = held.get(f, 0) + 1
        added.append(every)
        places.setdefault(tag, []).append(len(nodes))
        nodes.append(Node(nodes[-1] if nodes else None, tag, fresh))
        hidden += tag in HIDDEN

    def close(upto: int) -> None:
        nonlocal hidden
        flush()
        while len(nodes) > upto:
            tag = nodes.pop().tag
            places[tag].pop()
            for f in added.pop():
                held[f] -= 1
            hidden -= tag in HIDDEN

    def highest(tags) -> int:
        return max((places[t][-1] for t in tags if places.get(t)), default=-1)

    def text(s: str) -> None:
        nonlocal linked
        if s and not hidden:
            buffer.append(s)
            if links:
                linked += len(s)

    at, n = 0, len(page)
    skip = [0]
    for start, end, name, closing, rest in marks(page, skip):
        text(page[at:start])
        at = end
        if not name:
            text(rest)
            continue
        if name in INLINE and name not in HIDDEN:
            if name == "a":
                links = 0 if closing else 1
            elif name in ("br", "img", "input"):
                text(" ")
            continue
        if closing:
            if places.get(name):
                close(places[name][-1])
            elif name == "p":
                flush()
            continue
        if name in RAW:
            done = re.compile(rf"</{name}\s*>", re.I).search(page, at)
            stop = done.start() if done else n
            if name not in HIDDEN:
                flush()
                open_(name, [])
                text(page[at:stop])
                close(len(nodes) - 1)
            at = skip[0] = done.end() if done else n
            continue
        if name == "body" and places.get("head"):
            close(places["head"][0])
        if name in ENDS_P and places.get("p"):
            close(places["p"][-1])
        if name in ENDS_OWN:
            while (own := highest(ENDS_OWN[name])) > highest(SCOPE):
                close(own)
                if name not in ("tr", "tbody", "thead"):
                    break
        flush()
        if name not in VOID:
            open_(name, [w for a in _NAMES.finditer(rest) for w in _PART.findall((a[2] or a[3] or a[4] or "").lower())] if rest else [])
    text(page[at:])
    flush()
    return out


def own_features(found: list[Block]) -> list[list[str]]:
    """Feature names of each block, without those of its ancestors."""
    out = []
    last = len(found) - 1
    for i, b in enumerate(found):
        words = b.text.count(" ") + 1
        own = b.node.tag if b.node else "-"
        f = [f"own={own}", f"words={min(words.bit_length(), 7)}", f"linked={b.linked * 4 // max(1, len(b.text) + 1)}", f"ends={b.text[-1] if b.text[-1] in '.!?:,;' else '-'}", "first" if not i else "last" if i == last else "inner", "bias"]
        if "©" in b.text or "copyright" in b.text.lower():
            f.append("copyright")
        if b.node and b.node.main:
            f.append(f"main+own={own}")
        out.append(f)
    return out


def describe(found: list[Block]) -> list[list[str]]:
    """All feature names of each block."""
    out = own_features(found)
    for f, b in zip(out, found, strict=True):
        node = b.node
        while node:
            f += node.fresh
            node = node.parent
    return out


class Field:
    """Weights of features and transitions for the labels 0 (page furniture) and 1 (article)."""

    def __init__(self, weights: dict[str, float], step: np.ndarray, start: np.ndarray):
        self.weights, self.step, self.start = weights, step.tolist(), start.tolist()

    def scores(self, found: list[Block]) -> list[float]:
        """What the features of each block weigh. A node's score holds those of its ancestors and is added up once."""
        w = self.weights.get
        out = []
        for b, own in zip(found, own_features(found), strict=True):
            way, node = [], b.node
            while node and node.score is None:
                way.append(node)
                node = node.parent
            score = node.score if node else 0.0
            for node in reversed(way):
                score = node.score = score + sum(w(x, 0.0) for x in node.fresh)
            out.append(score + sum(w(x, 0.0) for x in own))
        return out

    def decode(self, features: list[list[str]]) -> list[bool]:
        return self.path([sum(self.weights.get(x, 0.0) for x in f) for f in features])

    def path(self, scores: list[float]) -> list[bool]:
        """The likeliest labels of a page; on a tie, page furniture."""
        if not scores:
            return []
        (s00, s01), (s10, s11) = self.step
        back = []
        zero, one = self.start
        for i, score in enumerate(scores):
            if i:
                from0 = (zero + s00 < one + s10, zero + s01 < one + s11)
                zero, one = max(zero + s00, one + s10), max(zero + s01, one + s11)
                back.append(from0)
            one += score
        label = one > zero
        out = [label]
        for b in reversed(back):
            label = b[label]
            out.append(label)
        return out[::-1]


def fit(pages: list[tuple[list[list[str]], list[int]]], rounds: int = 120, step: float = 0.15, decay: float = 1e-3) -> Field:
    """Maximum likelihood with an L2 penalty, by Adam over all pages at once."""
    pages = [p for p in pages if p[0]]
    index: dict[str, int] = {}
    rows, cols = [], []
    longest, n = max(len(f) for f, _ in pages), len(pages)
    y, mask = np.zeros((n, longest), int), np.zeros((n, longest), bool)
    for i, (fs, ys) in enumerate(pages):
        y[i, : len(ys)], mask[i, : len(ys)] = ys, True
        for j, f in enumerate(fs):
            for x in f:
                rows.append(i * longest + j)
                cols.append(index.setdefault(x, len(index)))
    rows, cols = np.array(rows), np.array(cols)
    p = {"w": np.zeros(len(index)), "step": np.zeros((2, 2)), "start": np.zeros(2)}
    m, s = ({k: np.zeros_like(v) for k, v in p.items()} for _ in range(2))
    lse = lambda a, axis: np.log(np.exp(a - a.max(axis, keepdims=True)).sum(axis)) + a.max(axis)
    for t in range(1, rounds + 1):
        one = np.bincount(rows, p["w"][cols], n * longest).reshape(n, longest)
        e = np.stack([np.zeros_like(one), one], 2)
        forward, backward = np.zeros((n, longest, 2)), np.zeros((n, longest, 2))
        forward[:, 0] = p["start"] + e[:, 0]
        for j in range(1, longest):
            forward[:, j] = np.where(mask[:, j, None], lse(forward[:, j - 1, :, None] + p["step"], 1) + e[:, j], forward[:, j - 1])
        for j in range(longest - 2, -1, -1):
            backward[:, j] = np.where(mask[:, j + 1, None], lse(p["step"][None] + (e[:, j + 1] + backward[:, j + 1])[:, None], 2), 0)
        z = lse(forward[:, -1], 1)
        marginal = np.exp(forward + backward - z[:, None, None]) * mask[:, :, None]
        g = {"w": np.bincount(cols, (marginal[:, :, 1] - y * mask).ravel()[rows], len(index)), "start": marginal[:, 0].sum(0) - np.bincount(y[:, 0], minlength=2), "step": np.zeros((2, 2))}
        for a in (0, 1):
            for b in (0, 1):
                pair = np.exp(forward[:, :-1, a] + p["step"][a, b] + e[:, 1:, b] + backward[:, 1:, b] - z[:, None]) * mask[:, 1:]
                g["step"][a, b] = pair.sum() - ((y[:, :-1] == a) & (y[:, 1:] == b) & mask[:, 1:]).sum()
        for k in p:
            d = g[k] / n + decay * p[k]
            m[k], s[k] = 0.9 * m[k] + 0.1 * d, 0.999 * s[k] + 0.001 * d * d
            p[k] = p[k] - step * (m[k] / (1 - 0.9**t)) / (np.sqrt(s[k] / (1 - 0.999**t)) + 1e-8)
    return Field({k: float(p["w"][i]) for k, i in index.items()}, p["step"], p["start"])


def labelled_page(rng: random.Random) -> tuple[str, list[str]]:
    """A page in one of many layouts and the blocks of its article."""
    sounds = rng.sample(["ka", "lo", "mi", "ren", "tu", "sor", "vel", "dan", "pi", "gru", "esh", "oni", "ath", "é", "ün", "ño"], 9)
    word = lambda: "".join(rng.choice(sounds) for _ in range(rng.randint(1, 4)))

    def sentence(low: int, high: int, end: str = ".") -> str:
        s = " ".join(word() for _ in range(rng.randint(low, high)))
        return s.capitalize() + end

    main: list[str] = []

    def body(s: str) -> str:
        main.append(s)
        return html.escape(s) if rng.random() < 0.8 else html.escape(s).replace("é", "&eacute;").replace("ü", "&uuml;")

    def para() -> str:
        s = " ".join(sentence(2, 25, rng.choice("...?!")) for _ in range(rng.choice([1, 1, 2, 3, 6])))
        if rng.random() < 0.1:
            s = " ".join(word() for _ in range(rng.randint(1, 4)))
        t = body(s)
        kind = rng.random()
        if kind < 0.15:
            return f"<p><b>{t}<br>"
        if kind < 0.3:
            words = t.split(" ")
            k = rng.randrange(len(words))
            words[k] = rng.choice([f'<a href="/{word()}">{words[k]}</a>', f"<em>{words[k]}</em>", f"<strong>{words[k]}</strong>"])
            return f"<p>{' '.join(words)}</p>"
        if kind < 0.36:
            return f"<blockquote>{t}</blockquote>"
        if kind < 0.4:
            return f"<div>{t}</div>"
        return f"<p>{t}</p>"

    def links(n: int, wrap: bool) -> str:
        each = [f'<a href="/{word()}">{html.escape(rng.choice([word(), sentence(1, 5, "")]))}</a>' for _ in range(n)]
        return "<ul>" + "".join(f"<li>{x}</li>" for x in each) + "</ul>" if wrap else " | ".join(each)

    names = lambda *xs: rng.choice(['class="{}"', 'id="{}"', "class={}"]).format(rng.choice(xs))
    short = lambda: sentence(2, 12)

    def menu() -> str:
        tag = rng.choice(["nav", "nav", "div", "header"])
        return f"<{tag} {names('nav', 'menu', 'navbar', 'main-menu', 'site-navigation', 'top-nav', 'breadcrumb') if tag == 'div' or rng.random() < 0.4 else ''}>{links(rng.randint(2, 8), rng.random() < 0.8)}</{tag}>"

    def header() -> str:
        return f"<header {names('site-header', 'masthead', 'header') if rng.random() < 0.5 else ''}>{rng.choice(['<h1>{}</h1>', '<div>{}</div>', '<p>{}</p>', '<h2>{}</h2>']).format(sentence(1, 5, ''))}{links(3, True) if rng.random() < 0.4 else ''}</header>"

    def advert() -> str:
        tag = rng.choice(["div", "div", "aside", "section"])
        return f"<{tag} {names('ad', 'ads', 'advert', 'advertisement', 'ad-banner', 'sponsored', 'promo', 'banner')}>{rng.choice(['{}', '<p>{}</p>', '<a href=x>{}</a>']).format(' '.join(short() for _ in range(rng.randint(1, 3))))}</{tag}>"

    def notice() -> str:
        return f"<div {names('cookie', 'cookie-notice', 'notice', 'consent', 'alert', 'gdpr', 'newsletter', 'popup')}><p>{short()}</p>{'<button>' + word() + '</button>' if rng.random() < 0.6 else ''}</div>"

    def aside() -> str:
        tag = rng.choice(["aside", "aside", "div"])
        inner = links(rng.randint(2, 6), True) if rng.random() < 0.5 else "".join(f"<p>{' '.join(short() for _ in range(rng.randint(1, 3)))}</p>" for _ in range(rng.randint(1, 3)))
        return f"<{tag} {names('sidebar', 'side-bar', 'widget', 'related', 'related-posts', 'recommended', 'share', 'social') if tag == 'div' or rng.random() < 0.5 else ''}><h3>{sentence(1, 3, '')}</h3>{inner}</{tag}>"

    def form() -> str:
        return f"<form {names('search', 'subscribe', 'login', 'contact') if rng.random() < 0.6 else ''}><label>{word()}</label><input name=q><p>{short()}</p><button>{word()}</button></form>"

    def comments() -> str:
        tag = rng.choice(["section", "div", "ol", "aside"])
        each = rng.choice(["<p>{}</p>", "<div class=comment><p>{}</p></div>", "<li class=comment>{}</li>", "<article class=comment><p>{}</p></article>", "<div class=comment-body>{}</div>"])
        return f"<{tag} {names('comments', 'comment-list', 'reader-comments', 'disqus_thread', 'responses', 'replies')}>{'<h2>' + sentence(1, 3, '') + '</h2>' if tag != 'ol' and rng.random() < 0.7 else ''}{''.join(each.format(' '.join(sentence(3, 20) for _ in range(rng.randint(1, 4)))) for _ in range(rng.randint(1, 5)))}</{tag}>"

    def footer() -> str:
        tag = rng.choice(["footer", "footer", "footer", "div"])
        text = f"&copy; {word()}.example.org &middot; {' '.join(short() for _ in range(rng.randint(0, 3)))}" if rng.random() < 0.6 else links(4, rng.random() < 0.5) + short()
        return f"<{tag} {names('footer', 'site-footer', 'copyright', 'colophon', 'bottom') if tag == 'div' or rng.random() < 0.3 else ''}>{rng.choice(['{}', '<p>{}</p>']).format(text)}</{tag}>"

    parts = []
    if rng.random() < 0.85:
        h = rng.choice(["h1", "h1", "h2"])
        parts.append(f"<{h}>{body(sentence(1, 10, rng.choice(['', '', '.'])))}</{h}>")
    if rng.random() < 0.1:
        parts[:] = [f"<header>{x}</header>" for x in parts]
    for _ in range(rng.choice([1, 2, 3, 5, 8, 12])):
        kind = rng.random()
        if kind < 0.8:
            parts.append(para())
        elif kind < 0.87:
            parts.append(f"<{(h := rng.choice(['h2', 'h3', 'h4']))}>{body(sentence(1, 6, ''))}</{h}>")
        elif kind < 0.93:
            t = rng.choice(["ul", "ol"])
            parts.append(f"<{t}>{''.join(f'<li>{body(sentence(1, 15, rng.choice(["", "."])))}</li>' for _ in range(rng.randint(1, 5)))}</{t}>")
        elif kind < 0.96:
            parts.append(f"<pre>{body(sentence(2, 9))}</pre>")
        elif kind < 0.98:
            parts.append(f"<table><tr><td>{body(word())}</td><td>{body(word())}</td></tr></table>")
        else:
            parts.append(rng.choice([advert, aside, notice])())
    if rng.random() < 0.12:
        parts.append(rng.choice([comments, aside, form, advert])())
    tag, attrs = rng.choice([("article", ""), ("article", ""), ("article", ""), ("article", names("post", "story", "entry")), ("main", ""), ("div", names("content", "article", "article-body", "post-content", "entry-content", "main-content", "story")), ("section", names("content", "article", "post"))])
    text = f"<{tag} {attrs}>{''.join(parts)}</{tag}>"
    if tag == "article" and rng.random() < 0.25:
        text = f"<main>{text}</main>"
    before = [f() for f in (menu, header, notice, advert, form) if rng.random() < 0.4]
    after = [f() for f in (aside, comments, form, advert, footer, notice) if rng.random() < 0.4]
    rng.shuffle(before)
    if rng.random() < 0.6:
        rng.shuffle(after)
    page = "".join([*before, text, *after])
    if rng.random() < 0.3:
        page = f"<div {names('page', 'wrapper', 'container')}>{page}</div>"
    return f'<!DOCTYPE html><html><head><meta charset="utf-8"><title>{sentence(1, 8, "")}</title><style>p{{margin:0}}</style><script>var t="</p>";</script></head><body>{page}{rng.choice(["</body></html>", ""])}', [" ".join(x.split()) for x in main]


def labels(found: list[Block], article: list[str]) -> list[int]:
    """1 for the blocks that are the article's, matched in order."""
    out, left = [], list(article)
    for b in found:
        hit = bool(left) and b.text == left[0]
        if hit:
            left.pop(0)
        out.append(int(hit))
    return out


@lru_cache(maxsize=1)
def trained(pages: int = 900, seed: int = 17) -> Field:
    rng, known = random.Random(seed), []
    for _ in range(pages):
        page, article = labelled_page(rng)
        found = blocks(page)
        known.append((describe(found), labels(found, article)))
    return fit(known)


def main_text(page: str | None, field: Field) -> str:
    found = blocks(page)
    return "\n".join(b.text for b, keep in zip(found, field.path(field.scores(found)), strict=True) if keep)


def extract(pages: DataFrame, field: Field | None = None, key: str = "page_id", page: str = "html", keep: tuple[str, ...] = ("url",)) -> DataFrame:
    """One row for each row of ``pages``: key, the columns in ``keep``, the article's text and its code points.

    Null and empty pages, and pages without an article, have an empty text. Pages of any length are read whole. Repeated rows give repeated
    results; other columns are ignored.
    """
    sent = pages.sparkSession.sparkContext.broadcast(field or trained())
    carried = pages.select(pages[key].alias("key"), pages[page].alias("page"), *(pages[c].alias(f"keep_{i}") for i, c in enumerate(keep)))
    kept = [c for c in carried.columns if c != "page"]

    def run(cols: dict[str, list]) -> dict[str, list]:
        texts = [main_text(p, sent.value) for p in cols["page"]]
        return {c: cols[c] for c in kept} | {"text": texts, "n_chars": [len(t) for t in texts]}

    kinds = ", ".join(f"{c} {carried.schema[c].dataType.simpleString()}" for c in kept)
    return map_rows(carried, run, f"{kinds}, text string, n_chars long").withColumnsRenamed({"key": key} | {f"keep_{i}": c for i, c in enumerate(keep)})
