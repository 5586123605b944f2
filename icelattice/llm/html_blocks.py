"""Main text of web pages by a recurrent block labeller (operator 10).

A page becomes a sequence of leaf blocks: the text between two block-level tags, with the path of
open tags above it. Each block is a vector (its hashed tag path and attributes, counts of all its
words by hash, scaled to length one, and a few more counts). A bidirectional LSTM in numpy reads the blocks of a page from both ends, so that each
block is labelled in the light of the whole page; blocks labelled as content are the main text.

The network is trained here, on pages made by a rule (`training_pages`) that draws layouts with
menus, headers, sidebars, notices, adverts, forms, comments and footers around articles. Training
takes a few seconds on the driver; the weights (under 1 MB) go to the executors with the function,
which labels pages of like length together.

Scripts, styles, comments, templates and the like never become blocks. Character references are
decoded (also without a semicolon where HTML allows it), white space inside a block becomes one
space, and blocks are joined in page order by two newlines.

Edges: null and empty pages give an empty text, as do pages without content blocks; unclosed and
stray tags are repaired as a stack allows (a head without end tag ends where a tag or text that it cannot
hold begins, drawings end at a tag of text, a noscript that is never closed hides nothing; what follows
an unclosed iframe, object, canvas, audio or video is its content in HTML too, and stays hidden); very long pages are read whole; equal pages give equal
texts, repeated rows each their own; a null page_id or url stays null. Other columns are ignored.
"""

from __future__ import annotations

import html as entities
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import plain, slices

# What HTML says of its elements.
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre search section select summary table tbody td tfoot th thead tr ul title button label".split())
HIDDEN = frozenset("script style noscript template svg math head iframe object canvas audio video textarea".split())
RAW = frozenset("script style textarea title".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
CLOSES = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_HEAD = frozenset("html head base basefont bgsound link meta title noscript noframes style script template".split())  # may stand in a head
_DRAWING = frozenset("svg math".split())
_HTML_INSIDE = frozenset("foreignobject desc title annotation-xml mi mo mn ms mtext".split())  # parts of drawings that hold HTML
_ENDS_DRAWING = frozenset("b big blockquote body br center code dd div dl dt em embed h1 h2 h3 h4 h5 h6 head hr i img li listing menu meta nobr ol p pre ruby s small span strong strike sub sup table tt u ul var".split())
_NOSCRIPT_END = re.compile(r"</noscript\s*>", re.I)
_ENDS_P = BLOCKS - {"option", "label", "button", "td", "th", "tr"}
_WALLS = frozenset("table td th div article section body ul ol aside nav main header footer form blockquote".split())
_TAG = re.compile(r"<(?:!--.*?(?:-->|$)|[!?][^>]*>?|(/?)([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*'|[\"'])*?)(/?)(?:>|$))", re.S)
_ATTRIBUTE = re.compile(r"([A-Za-z_:][-\w:.]*)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))")
_WORDS = re.compile(r"[A-Za-z]+")
_TOKENS = re.compile(r"\w+|[^\w\s]")
_WHITE = re.compile(r"\s+")


@dataclass(frozen=True)
class Block:
    text: str
    path: tuple[str, ...]  # open tags, outermost first
    marks: tuple[str, ...]  # words of class, id and role on the path
    links: int  # characters inside links


def blocks_of(page: str | None) -> list[Block]:
    """The leaf blocks of a page, in page order."""
    out: list[Block] = []
    stack: list[tuple[str, tuple[str, ...]]] = []
    parts: list[str] = []
    hidden = links = 0
    open_links = 0

    def flush() -> None:
        nonlocal links
        if parts:
            text = _WHITE.sub(" ", entities.unescape("".join(parts))).strip()
            if text:
                out.append(Block(text, tuple(t for t, _ in stack), tuple(m for _, ms in stack for m in ms), min(links, len(text))))
            parts.clear()
        links = 0

    def pop(to: int) -> None:
        nonlocal hidden, open_links
        while len(stack) > to:
            tag, _ = stack[-1]
            if tag in BLOCKS:
                flush()
            stack.pop()
            hidden -= tag in HIDDEN
            open_links -= tag == "a"

    def end_hidden(tag: str) -> None:
        """Close drawings and a head that cannot hold this tag."""
        if tag in _ENDS_DRAWING:
            outermost = None
            for depth in range(len(stack) - 1, -1, -1):
                if stack[depth][0] in _DRAWING:
                    outermost = depth
                elif stack[depth][0] in _HTML_INSIDE:
                    break
            if outermost is not None:
                pop(outermost)
        if tag not in _HEAD:
            names = [t for t, _ in stack]
            if "head" in names:
                above = names[names.index("head") + 1 :]
                if not above or (tag in ("body", "frameset") and "template" not in above):
                    pop(names.index("head"))

    page = page or ""
    at = 0
    last_noscript_end = max((m.start() for m in _NOSCRIPT_END.finditer(page)), default=-1)
    while True:
        found = _TAG.search(page, at)
        text = page[at : found.start()] if found else page[at:]
        if hidden and stack[-1][0] == "head" and text.strip(" \t\n\f\r"):
            pop(len(stack) - 1)
        if text and not hidden:
            parts.append(text)
            links += len(text) if open_links else 0
        if not found:
            break
        at = found.end()
        tag = (found[2] or "").lower()
        if not tag:
            continue
        if found[1]:
            for depth in range(len(stack) - 1, -1, -1):
                if stack[depth][0] == tag:
                    pop(depth)
                    break
                if stack[depth][0] in _WALLS and tag not in _WALLS and tag != "template":
                    break
            else:
                if tag in BLOCKS:
                    flush()
            continue
        if hidden:
            end_hidden(tag)
        if tag == "br":
            if not hidden:
                parts.append(" ")
            continue
        if tag in BLOCKS and not hidden:
            flush()
        if tag in _ENDS_P or tag in CLOSES:
            over = CLOSES.get(tag, set()) | ({"p"} if tag in _ENDS_P else set())
            for depth in range(len(stack) - 1, -1, -1):
                name = stack[depth][0]
                if name in over:
                    pop(depth)
                    break
                if name in _WALLS:
                    break
        if tag in VOID or found[4]:
            continue
        marks = tuple(w for name, a, b, c in _ATTRIBUTE.findall(found[3]) if name.lower() in ("class", "id", "role") for w in _WORDS.findall((a or b or c).lower()))
        if tag in RAW and tag != "title":
            end = re.compile(rf"</{tag}\s*>", re.I).search(page, at)
            at = end.end() if end else len(page)
            continue
        if tag == "noscript":
            if at <= last_noscript_end:
                at = _NOSCRIPT_END.search(page, at).end()
            continue
        stack.append((tag, marks))
        hidden += tag in HIDDEN
        open_links += tag == "a"
    pop(0)
    flush()
    return out


# ---------------------------------------------------------------- vectors

_PATH, _MARK, _WORD, _PLAIN = 128, 128, 256, 12
WIDTH = _PATH + _MARK + _WORD + _PLAIN


@lru_cache(maxsize=1 << 16)
def _slot(kind: str, word: str, room: int) -> int:
    return zlib.crc32(f"{kind}:{word}".encode()) % room


def vectors(blocks: list[Block]) -> np.ndarray:
    """One row for each block of a page."""
    x = np.zeros((len(blocks), WIDTH), np.float32)
    for i, b in enumerate(blocks):
        row = x[i]
        for tag in b.path:
            row[_slot("in", tag, _PATH)] = 1
        for tag in b.path[-2:]:
            row[_slot("near", tag, _PATH)] = 1
        for mark in b.marks:
            row[_PATH + _slot("mark", mark, _MARK)] = 1
        words = b.text.split()
        hashed = np.bincount([zlib.crc32(w.encode("utf-8", "replace")) % _WORD for w in _TOKENS.findall(b.text.lower())] or [0], minlength=_WORD)
        row[_PATH + _MARK : _PATH + _MARK + _WORD] = hashed / np.sqrt(hashed @ hashed)
        n = len(b.text)
        row[-_PLAIN:] = (
            min(np.log1p(n) / 8, 1.5),
            min(np.log1p(len(words)) / 6, 1.5),
            b.links / n,
            (b.text[-1] in ".!?…\"”»") * 1.0,
            min(b.text.count(".") / 5, 1.0),
            min(b.text.count(",") / 5, 1.0),
            b.text.startswith(("©", "(c)", "Copyright")) * 1.0,
            (n < 25) * 1.0,
            (n > 120) * 1.0,
            min(i / 20, 1.0),
            min((len(blocks) - 1 - i) / 20, 1.0),
            1.0,
        )
    return x


# ---------------------------------------------------------------- the network


@dataclass(frozen=True)
class Labeller:
    """A projection of block vectors, an LSTM in each direction, and a logistic output."""

    project: np.ndarray
    forward: np.ndarray
    backward: np.ndarray
    out: np.ndarray
    hidden: int


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def _run(x: np.ndarray, w: np.ndarray, hidden: int, mask: np.ndarray) -> tuple[np.ndarray, list]:
    """An LSTM over (time, pages, inputs); where mask is 0 the state stays."""
    h, c = np.zeros((x.shape[1], hidden), np.float32), np.zeros((x.shape[1], hidden), np.float32)
    states, memory = [], []
    for t in range(len(x)):
        z = np.concatenate([x[t], h, np.ones((len(h), 1), np.float32)], 1)
        a = z @ w
        i, f, o = (_sigmoid(a[:, k * hidden : (k + 1) * hidden]) for k in range(3))
        g = np.tanh(a[:, 3 * hidden :])
        m = mask[t][:, None]
        c_new = m * (f * c + i * g) + (1 - m) * c
        tc = np.tanh(c_new)
        h_new = m * (o * tc) + (1 - m) * h
        memory.append((z, i, f, o, g, c, tc, m))
        h, c = h_new, c_new
        states.append(h)
    return np.stack(states), memory


def _back(d: np.ndarray, memory: list, w: np.ndarray, hidden: int, n_in: int) -> tuple[np.ndarray, np.ndarray]:
    """Gradients of the weights and of the inputs."""
    gw, gx = np.zeros_like(w), []
    dh, dc = np.zeros_like(d[0]), np.zeros_like(d[0])
    for t in range(len(d) - 1, -1, -1):
        z, i, f, o, g, c, tc, m = memory[t]
        dh = dh + d[t]
        inner = dh * m
        dcn = dc + inner * o * (1 - tc**2)
        live = dcn * m
        a = np.concatenate([live * g * i * (1 - i), live * c * f * (1 - f), inner * tc * o * (1 - o), live * i * (1 - g**2)], 1)
        gw += z.T @ a
        dz = a @ w.T
        gx.append(dz[:, :n_in])
        dh = dz[:, n_in : n_in + hidden] + dh * (1 - m)
        dc = live * f + dcn * (1 - m)
    return gw, np.stack(gx[::-1])


def _padded(pages: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    longest = max(len(p) for p in pages)
    x = np.zeros((longest, len(pages), WIDTH), np.float32)
    mask = np.zeros((longest, len(pages)), np.float32)
    for k, p in enumerate(pages):
        x[: len(p), k], mask[: len(p), k] = p, 1
    return x, mask


def _forward(x: np.ndarray, mask: np.ndarray, m: Labeller) -> tuple:
    e = np.tanh(x @ m.project)
    a, ma = _run(e, m.forward, m.hidden, mask)
    b, mb = _run(e[::-1], m.backward, m.hidden, mask[::-1])
    b = b[::-1]
    top = np.concatenate([a, b, e, np.ones((*e.shape[:2], 1), np.float32)], 2)
    return e, ma, mb, top, _sigmoid(top @ m.out)


def content(pages: list[np.ndarray], m: Labeller, cells: int = 1 << 14) -> list[np.ndarray]:
    """Probability that each block is content. Pages of like length are labelled together, about `cells` blocks at a time."""
    out: list[np.ndarray] = [np.zeros(0, np.float32)] * len(pages)
    order = [i for i in sorted(range(len(pages)), key=lambda i: len(pages[i])) if len(pages[i])]
    start = 0
    while start < len(order):
        stop = start + 1
        while stop < len(order) and len(pages[order[stop]]) * (stop + 1 - start) <= cells:
            stop += 1
        group = order[start:stop]
        x, mask = _padded([pages[i] for i in group])
        p = _forward(x, mask, m)[4]
        for k, i in enumerate(group):
            out[i] = p[: len(pages[i]), k]
        start = stop
    return out


# ---------------------------------------------------------------- training


def training_pages(n: int, seed: int) -> list[tuple[str, list[str]]]:
    """Pages made by a rule, with the blocks of their main texts."""
    rng = np.random.default_rng(seed)
    syllables = "ka lo mi ren ta vo sel dra po ni ur eth an ing ous ter ba cu fi gol hem jo qua wis yar zen os ia él ñu ß ö".split()

    def pick(*options):
        return options[int(rng.integers(len(options)))]

    def chance(p: float) -> bool:
        return bool(rng.random() < p)

    def word() -> str:
        return "".join(syllables[int(k)] for k in rng.integers(len(syllables), size=int(rng.integers(1, 5))))

    def words(low: int, high: int) -> str:
        return " ".join(word() for _ in range(int(rng.integers(low, high + 1))))

    # words of menus and notices also occur in articles, so no word alone tells
    topics = "comment comments cookie cookies copyright advert advertising sponsored subscribe newsletter menu login search related share privacy terms footer header rights reserved follow sign consent policy © 2024".split()

    def sentence() -> str:
        text = words(1, 14).split(" ")
        if chance(0.25):
            for _ in range(int(rng.integers(1, 4))):
                text.insert(int(rng.integers(len(text) + 1)), pick(*topics))
        return " ".join(text).capitalize() + pick(".", ".", ".", "!", "?")

    def sentences(low: int, high: int) -> str:
        return " ".join(sentence() for _ in range(int(rng.integers(low, high + 1))))

    def prose() -> str:
        return sentences(1, 8) if chance(0.75) else words(1, 4).capitalize() + pick(".", "")

    def attributes(*names: str) -> str:
        return f' {pick("class", "id")}="{pick(*names)}{pick("", "", "-" + word()[:4], " " + word())}"' if names and chance(0.85) else ""

    def links(kind: str) -> str:
        items = [f'<a href="/{k}">{words(1, 3)}</a>' for k in range(int(rng.integers(2, 9)))]
        return "<ul>" + "".join(f"<li>{i}</li>" for i in items) + "</ul>" if chance(0.7) else pick(" | ", " ", "").join(items)

    def extra() -> str:
        kind = int(rng.integers(10))
        if kind == 0:
            return f"<nav{attributes('nav', 'menu', 'topnav', 'breadcrumb')}>{links('nav')}</nav>" if chance(0.7) else f'<div class="{pick("menu", "nav", "navbar", "breadcrumbs")}">{links("menu")}</div>'
        if kind == 1:
            return f"<header{attributes('header', 'masthead', 'top')}>{pick('<h1>', '<p>', '<div>', '')}{words(1, 5)}{pick('', '<p>' + sentences(1, 2) + '</p>')}</header>" if chance(0.8) else f'<div class="{pick("header", "masthead", "banner", "site-header")}">{words(1, 6)}</div>'
        if kind == 2:
            body = f"<h{pick(2, 3)}>{words(1, 3)}</h3>{pick(links('side'), '<p>' + prose() + '</p>')}"
            return f"<aside{attributes('sidebar', 'related', 'widget')}>{body}</aside>" if chance(0.6) else f'<div class="{pick("sidebar", "widget", "related", "side")}">{body}</div>'
        if kind == 3:
            return f'<div{pick(" role=" + chr(34) + "alert" + chr(34), "")} class="{pick("cookie", "cookie-banner", "notice", "consent", "gdpr", "popup", "newsletter", "alert")}">{pick("<p>", "")}{prose()}{pick("<button>OK</button>", "<button>" + word() + "</button>", "")}</div>'
        if kind in (4, 5):
            return f'<{pick("div", "div", "section", "aside")} class="{pick("ad", "ads", "advert", "sponsored", "promo", "ad-slot", "banner-ad", "advertisement")}">{pick("<p>", "", "")}{prose()}</div>'
        if kind == 6:
            return f'<form{attributes("search", "subscribe", "login")}><label>{words(1, 3)}</label><input name="q"><{pick("button", "p")}>{words(1, 8)}</{pick("button", "p")}></form>'
        if kind == 7:
            rows = "".join(f'<{pick("div", "li", "p", "article")} class="{pick("comment", "reply", "comment-body")}">{pick("<b>" + word() + "</b> ", "")}{pick("<p>", "")}{prose()}</div>' for _ in range(int(rng.integers(1, 5))))
            return f'<{pick("section", "div", "ol")} {pick("id", "class")}="{pick("comments", "comments-area", "discussion", "respond", "replies")}"><h3>{pick("Comments", words(1, 2))}</h3>{rows}</section>'
        if kind == 8:
            return f'<div class="{pick("share", "social", "tags", "meta", "byline", "pagination", "related-posts")}">{links("share")}</div>'
        return f"<div><a href='/x'>{words(1, 4)}</a> <a href='/y'>{words(1, 3)}</a></div>"

    def footer() -> str:
        inner = f"{pick('&copy; ', '© ', 'Copyright ')}{pick('', '2024 ')}{word()}.example.com {pick('&middot; ', '')}{prose()}"
        return f"<footer{attributes('footer')}>{pick('<p>', '')}{inner}{pick(links('foot'), '')}</footer>" if chance(0.85) else f'<div class="{pick("footer", "site-footer", "bottom")}">{inner}</div>'

    made = []
    for _ in range(n):
        body: list[str] = []
        main: list[str] = []

        def paragraph() -> str:
            text = prose()
            main.append(text)
            kind = rng.random()
            if kind < 0.12:
                return f"<p><b>{text}<br>"
            if kind < 0.2:
                return f"<p>{text}"
            if kind < 0.28:
                cut = text.split(" ")
                k = int(rng.integers(len(cut)))
                return "<p>" + " ".join([*cut[:k], f'<a href="/z">{cut[k]}</a>', *cut[k + 1 :]]) + "</p>"
            if kind < 0.33:
                return f"<blockquote>{text}</blockquote>"
            if in_divs or kind < 0.38:
                return f"<div{pick('', '', attributes('text', 'paragraph', 'body', 'lead', word()))}>{text}</div>"
            return f"<p{pick('', '', '', attributes('text', 'lead', 'intro', word()))}>{text}</p>"

        def kept(tag: str, text: str) -> str:
            main.append(text)
            return f"<{tag}>{text}</{tag.split()[0]}>"

        def table() -> str:
            rows = ["".join(kept(pick("td", "td", "th") if r else "th", words(1, 6)) for _c in range(wide)) for wide in (int(rng.integers(1, 5)),) for r in range(int(rng.integers(2, 6)))]
            return f"<table{attributes('data', 'wikitable', word())}>" + "".join(f"<tr>{r}</tr>" for r in rows) + "</table>"

        def listing() -> str:
            main.append("\n".join(words(1, 6) for _l in range(int(rng.integers(1, 7)))))
            return f"<pre{pick('', '><code')}>{main[-1]}</{pick('pre', 'pre')}>"

        def terms() -> str:
            return "<dl>" + "".join(kept("dt", words(1, 3)) + kept("dd", prose()) for _t in range(int(rng.integers(1, 5)))) + "</dl>"

        def picture() -> str:
            return f"<figure{attributes('image', 'photo', 'wp-caption')}><img src='/{word()}.png'>" + (kept("figcaption", prose()) if chance(0.8) else "") + "</figure>"

        in_divs = chance(0.2)

        def heading(level: str) -> str:
            text = words(1, 8).capitalize() + pick(".", "", "")
            main.append(text)
            return f"<{level}>{text}</{level}>"

        inner = [heading(pick("h1", "h1", "h2"))] if chance(0.9) else []
        for _k in range(int(rng.integers(1, 16))):
            kind = rng.random()
            if kind < 0.66:
                inner.append(paragraph())
            elif kind < 0.8:
                inner.append(pick(table, listing, terms, picture, picture)())
            elif kind < 0.88:
                inner.append(heading(pick("h2", "h3")))
            elif kind < 0.93:
                items = [prose() for _j in range(int(rng.integers(2, 5)))]
                main.extend(items)
                inner.append(pick("<ul>", "<ol>") + "".join(f"<li>{i}</li>" for i in items) + "</ul>")
            elif chance(0.5):
                inner.append(f'<{pick("div", "aside", "figure")} class="{pick("ad", "ads", "advert", "promo", "related", "newsletter")}">{prose()}</{pick("div", "aside")}>')
        holder = pick("article", "article", "article", "main", "div class='content'", "div id='main'", "div class='post'", "section class='entry'", "div class='content'", "div class='story-text'", "div id='body'")
        nested = chance(0.25)
        name = holder.split()[0]
        around = pick("", "", "<div class='wrap'>", "<main>")
        head = [extra() for _k in range(int(rng.integers(0, 4)))]
        tail = [extra() for _k in range(int(rng.integers(0, 4)))]
        if nested:  # parts of an article in sections of their own
            cuts = sorted(int(rng.integers(len(inner) + 1)) for _k in range(2))
            part = pick("section", "div", "div class='section'", "div class='row'")
            inner = [f"<{part}>", *inner[: cuts[0]], f"</{part.split()[0]}>", *inner[cuts[0] : cuts[1]], f"<{part}>", *inner[cuts[1] :], f"</{part.split()[0]}>"]
        body = [*head, f"{around}<{holder}>", *inner, f"</{name}>", *([around.replace("<", "</").split(" ")[0].rstrip(">") + ">"] if around else []), *tail, footer() if chance(0.92) else ""]
        page = f"<!DOCTYPE html><html><head><meta charset='utf-8'><title>{words(1, 8)}</title><style>p{{margin:0}}</style><script>var t='</p>';</script></head><body>{''.join(body)}" + ("</body></html>" if chance(0.85) else "")
        made.append((page, [_WHITE.sub(" ", x).strip() for x in main]))
    return made


def _targets(blocks: list[Block], main: list[str]) -> np.ndarray:
    """Which blocks are the main text's, in order."""
    y, at = np.zeros(len(blocks), np.float32), 0
    for want in main:
        for i in range(at, len(blocks)):
            if blocks[i].text == want:
                y[i], at = 1, i + 1
                break
    return y


def train(n_pages: int = 2200, hidden: int = 24, size: int = 32, rounds: int = 8, seed: int = 7) -> Labeller:
    """Adam over batches of pages; the same seed gives the same weights."""
    rng = np.random.default_rng(seed)
    data = []
    for page, main in training_pages(n_pages, seed):
        blocks = blocks_of(page)
        data.append((vectors(blocks), _targets(blocks, main)))
    data.sort(key=lambda d: len(d[1]))

    def start(a: int, b: int) -> np.ndarray:
        return (rng.standard_normal((a, b)) / np.sqrt(a)).astype(np.float32)

    w = [start(WIDTH, size), start(size + hidden + 1, 4 * hidden), start(size + hidden + 1, 4 * hidden), start(2 * hidden + size + 1, 1)[:, 0]]
    for k in (1, 2):
        w[k][-1, hidden : 2 * hidden] = 1  # at first, remember
    first, second, step = [np.zeros_like(x) for x in w], [np.zeros_like(x) for x in w], 0
    groups = [data[i : i + 32] for i in range(0, len(data), 32)]
    for turn in range(rounds):
        for g in rng.permutation(len(groups)):
            x, mask = _padded([d[0] for d in groups[g]])
            y = np.zeros(mask.shape, np.float32)
            for k, (_, target) in enumerate(groups[g]):
                y[: len(target), k] = target
            m = Labeller(*w, hidden)
            e, ma, mb, top, p = _forward(x, mask, m)
            d = (p - y) * mask / mask.sum()
            g_out = np.einsum("tbk,tb->k", top, d)
            dt = d[:, :, None] * w[3]
            gf, de1 = _back(dt[:, :, :hidden], ma, w[1], hidden, size)
            gb, de2 = _back(dt[::-1, :, hidden : 2 * hidden], mb, w[2], hidden, size)
            de = (dt[:, :, 2 * hidden : 2 * hidden + size] + de1 + de2[::-1]) * (1 - e**2)
            grads = [np.einsum("tbi,tbj->ij", x, de, optimize=True), gf, gb, g_out]
            step += 1
            rate = 0.01 * (1 - turn / rounds) + 0.0005
            for k, grad in enumerate(grads):
                first[k] = 0.9 * first[k] + 0.1 * grad
                second[k] = 0.99 * second[k] + 0.01 * grad**2
                w[k] = (w[k] - rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return Labeller(*w, hidden)


@lru_cache(maxsize=1)
def trained() -> Labeller:
    return train()


# ---------------------------------------------------------------- extraction


def extract(pages: list[str | None], model: Labeller, threshold: float = 0.5) -> list[str]:
    """Main texts of some pages."""
    found = [blocks_of(p) for p in pages]
    scores = content([vectors(b) for b in found], model)
    return ["\n\n".join(b.text for b, s in zip(blocks, p) if s >= threshold) for blocks, p in zip(found, scores)]


def main_text(pages: DataFrame, model: Labeller | None = None, slice_bytes: int = 1 << 20) -> DataFrame:
    """page_id, url, text and n_chars of each page."""
    model = model or trained()
    pages = plain(pages, page_id="long", url="string", html="string")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "html", slice_bytes):
                texts = extract(part.column("html").to_pylist(), model)
                yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array([len(x) for x in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return pages.mapInArrow(run, "page_id long, url string, text string, n_chars long")
