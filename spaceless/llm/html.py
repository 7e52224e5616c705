"""Main text of web pages: a linear-chain conditional random field over DOM leaf blocks.

A page is cut into leaf blocks, the runs of text between block-level tags. Each block gets features of
its ancestor tags and attributes and of its text. The field has two labels, content and boilerplate;
it is trained on labelled pages that :func:`labelled_pages` makes up, and decoded by Viterbi.
"""

from __future__ import annotations

import html as entities
import random
import re
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

#: Tags without content, tags whose content is no text, and tags that don't end a block.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe noembed noframes xmp svg".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
#: Tags that an opening tag closes, up to the nearest of the tags that bound it.
CLOSES = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
PARAGRAPH_ENDS = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SECTIONS = frozenset("article aside body details div fieldset figure footer form header li main nav ol section table td th ul".split())

#: Markup ends with the page at the latest. A quote counts only where a value begins; possessive, so each letter is read once.
_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<![^>]*+(?:>|\Z)|<\?[^>]*+(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:=\s*+"[^"]*+"|=\s*+'[^']*+'|[^>])*+)(?:>|\Z)""", re.DOTALL)
_ATTRIBUTE = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.IGNORECASE)
_PART = re.compile(r"[a-z]+")
_SPACE = re.compile(r"\s+")
#: Elements nested deeper count as content of the element at this depth, as in browsers; their text stays. Searches for an open tag go as far.
DEPTH = 512


class Place:
    """Where an element stands: its tag, the marks (tags and attribute words) of it and its ancestors, and whether a link is open."""

    __slots__ = ("inner", "marks", "tag")

    def __init__(self, tag: str, marks: frozenset[str]):
        self.tag, self.marks = tag, marks
        self.inner: dict[tuple[str, tuple[str, ...]], Place] = {}

    def child(self, tag: str, words: tuple[str, ...]) -> Place:
        """Equal paths are one place, and a place without new marks shares its parent's set."""
        found = self.inner.get((tag, words))
        if found is None:
            new = {tag, *words} - self.marks
            found = self.inner[tag, words] = Place(tag, self.marks | new if new else self.marks)
        return found


Block = tuple[Place, str, float]
"""Place, text, share of the text inside links."""


def leaf_blocks(page: str) -> list[Block]:
    """The non-empty leaf blocks in page order; unclosed tags end with their block's parent."""
    stack: list[tuple[str, Place]] = []
    open_tags: dict[str, int] = {}
    root = Place("", frozenset())
    out: list[Block] = []
    text: list[str] = []
    linked = 0
    at, n = 0, len(page)

    def flush() -> None:
        nonlocal linked
        if text:
            whole = _SPACE.sub(" ", entities.unescape("".join(text))).strip()
            if whole:
                out.append((stack[-1][1] if stack else root, whole, min(1.0, linked / len(whole))))
            text.clear()
            linked = 0

    def pop_to(i: int) -> None:
        for tag, _ in stack[i:]:
            open_tags[tag] -= 1
        del stack[i:]

    def close(tags: frozenset[str] | set[str], bound: frozenset[str]) -> None:
        """Close the nearest open element of these tags above any of ``bound``."""
        if not any(open_tags.get(t) for t in tags):
            return
        for i in range(len(stack) - 1, max(-1, len(stack) - 1 - DEPTH), -1):
            if stack[i][0] in tags:
                pop_to(i)
                return
            if stack[i][0] in bound:
                return

    while at < n:
        m = _TOKEN.search(page, at)
        piece = page[at : m.start()] if m else page[at:]
        if piece:
            text.append(piece)
            if open_tags.get("a"):
                linked += len(piece.strip())
        if not m:
            break
        at = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if m[1]:  # an end tag closes the nearest open tag of its name
            if tag not in INLINE:
                flush()
            close({tag}, SECTIONS if tag in INLINE else frozenset())
            continue
        if tag in RAW:
            if not m[3].endswith("/"):
                end = re.compile(rf"</{re.escape(tag)}\s*>", re.IGNORECASE).search(page, at)
                at = end.end() if end else n
            continue
        if tag not in INLINE:
            flush()
            if tag in PARAGRAPH_ENDS or tag in CLOSES:
                close(CLOSES.get(tag, set()) | {"p"}, SECTIONS)
        if tag in VOID or m[3].endswith("/"):
            continue
        parent = stack[-1][1] if stack else root
        if len(stack) < DEPTH:
            words = tuple(f"@{w}" for a in _ATTRIBUTE.finditer(m[3]) for w in _PART.findall((a[2] or a[3] or a[4] or "").lower())) if m[3] else ()
            parent = parent.child(tag, words)
        stack.append((tag, parent))
        open_tags[tag] = open_tags.get(tag, 0) + 1
    flush()
    return out


_BUCKETS = (4, 12, 30, 80, 200)


def features(block: Block, before: Block | None) -> list[str]:
    place, text, linked = block
    size = sum(len(text.split(" ", b)) > b for b in _BUCKETS)
    out = ["bias", f"size{size}", f"linked{int(linked * 4)}", f"parent:{place.tag}"]
    out += [f"in:{m}" for m in place.marks]
    if text[-1] in ".!?…:;\"”»)":
        out.append("ends")
    if "©" in text or "copyright" in text.lower():
        out.append("copyright")
    if before is not None and before[0] is place:
        out.append("same")
    return out


class Crf:
    """Two labels (1: content); weights of features for label 1 against 0, of transitions, and of the start."""

    def __init__(self, weights: dict[str, float], step: np.ndarray):
        self.weights, self.step = weights, step

    def decode(self, blocks: list[Block]) -> list[int]:
        """The most probable labels."""
        get, (stay0, to1), (to0, stay1) = self.weights.get, self.step[0], self.step[1]
        a, b, back = 0.0, 0.0, []
        before = None
        for block in blocks:
            score = sum(get(f, 0.0) for f in features(block, before))
            if before is not None:
                from0, from1 = a + stay0 >= b + to0, b + stay1 >= a + to1
                a, b = max(a + stay0, b + to0), max(a + to1, b + stay1)
                back.append((0 if from0 else 1, 1 if from1 else 0))
            b += score
            before = block
        label = int(b > a)
        out = [label] * bool(blocks)
        for pair in reversed(back):
            label = pair[label]
            out.append(label)
        return out[::-1]


def fit(pages: list[tuple[list[Block], list[int]]], rounds: int = 60, l2: float = 0.02, rate: float = 0.5) -> Crf:
    """Maximise the conditional log-likelihood with adaptive gradient steps (forward-backward)."""
    index: dict[str, int] = {}
    rows = [[np.array([index.setdefault(f, len(index)) for f in features(b, bs[i - 1] if i else None)]) for i, b in enumerate(bs)] for bs, _ in pages]
    w, step = np.zeros(len(index)), np.zeros((2, 2))
    gw, gs = np.full(len(index), 1e-6), np.full((2, 2), 1e-6)
    for _ in range(rounds):
        dw, ds = -l2 * w, -l2 * step
        for fs, (_, ys) in zip(rows, pages, strict=True):
            if not fs:
                continue
            n = len(fs)
            unary = np.zeros((n, 2))
            unary[:, 1] = [w[f].sum() for f in fs]
            fwd, bwd = unary.copy(), np.zeros((n, 2))
            for i in range(1, n):
                fwd[i] += np.logaddexp(fwd[i - 1][0] + step[0], fwd[i - 1][1] + step[1])
            for i in range(n - 2, -1, -1):
                on = unary[i + 1] + bwd[i + 1]
                bwd[i] = np.logaddexp(step[:, 0] + on[0], step[:, 1] + on[1])
            total = np.logaddexp(fwd[-1][0], fwd[-1][1])
            one = np.exp(fwd[:, 1] + bwd[:, 1] - total)
            for f, y, p in zip(fs, ys, one, strict=True):
                dw[f] += y - p
            for i in range(1, n):
                ds[ys[i - 1], ys[i]] += 1
                ds -= np.exp(fwd[i - 1][:, None] + step + (unary[i] + bwd[i])[None, :] - total)
        gw += dw * dw
        gs += ds * ds
        w += rate * dw / np.sqrt(gw)
        step += rate * ds / np.sqrt(gs)
    return Crf({f: float(w[i]) for f, i in index.items()}, step)


#: Boxes around notices and adverts of the made-up pages.
NOTICES = (
    'div class="ad"', 'div class="ads"', 'div class="advert"', 'section class="advertisement"', 'div class="sponsored"', 'div class="promo"', 'div class="banner"', 'div class="cookie-notice"', 'div id="cookie-banner"',
    'div class="cookie-consent"', 'div class="notice"', 'p class="notice"', 'div role="alert"', 'div class="popup"', 'div class="newsletter"', 'div id="breadcrumbs"',
)
_SYLLABLES = "an be co da el fi go ha in ju ka lo mi no or pa qui re sol ta un ver wa xi yo zu ent ing tion schen eau ción".split()


def labelled_pages(count: int = 400, seed: int = 5) -> list[tuple[str, list[tuple[str, int]]]]:
    """Made-up pages and, in page order, the text and label of each of their blocks.

    The layouts differ in which tags, classes and optional parts they use; some pages lack the article
    tag, some leave tags unclosed, some are cut off.
    """
    rng = random.Random(seed)
    word = lambda: "".join(rng.choices(_SYLLABLES, k=rng.randint(1, 4)))
    sentence = lambda a, b: (" ".join(word() for _ in range(rng.randint(a, b)))).capitalize() + rng.choice("...!?")
    out = []
    for _ in range(count):
        blocks: list[tuple[str, int]] = []
        pick = rng.choice

        def block(text: str, label: int, blocks=blocks) -> str:
            blocks.append((text, label))
            return text

        def menu(tag: str) -> str:
            items = "".join(f'<li><a href="/{word()}">{block(word(), 0)}</a></li>' for _ in range(rng.randint(2, 8)))
            return f"<{tag}><ul>{items}</ul></{tag.split()[0]}>"

        def box(tag: str, a: int = 2, b: int = 30) -> str:
            return f"<{tag}>{block(sentence(a, b), 0)}</{tag.split()[0]}>"

        def form() -> str:
            return f'<form action="/x"><label>{block(word(), 0)}</label><input name="q"><div>{block(sentence(1, 6), 0)}</div></form>'

        def comments() -> str:
            outer, inner = pick(["section", "div", "aside", "ol"]), pick(["div", "li", "p", "article"])
            mark, wrap = pick(["comment", "comment", "comment-body", "reply", "response"]), inner != "p" and rng.random() < 0.5
            head = f"<h3>{block(sentence(1, 3), 0)}</h3>" if rng.random() < 0.4 else ""
            parts = [f'<{inner} class="{mark}">' + ("<p>" if wrap else "") + block(sentence(3, 40), 0) + ("</p>" if wrap else "") + f"</{inner}>" for _ in range(rng.randint(1, 4))]
            return f'<{outer} {pick(["id", "class"])}="{pick(["comments", "comment-list", "comments-area", "responses", "discussion", "reader-comments"])}">{head}{"".join(parts)}{form() if rng.random() < 0.3 else ""}</{outer}>'

        title = sentence(3, 12)
        page = ["<!DOCTYPE html><html><head><title>" + title + "</title><style>p{}</style><script>var a='<p>';</script></head><body>"]
        if rng.random() < 0.5:
            page.append(f'<header{pick(["", " class=top", " id=header"])}>' + (box("h2", 1, 5) if rng.random() < 0.5 else box("div", 1, 8)) + (menu("nav") if rng.random() < 0.4 else "") + "</header>")
        if rng.random() < 0.85:
            page.append(menu(pick(["nav", "nav", 'div class="menu"', 'div id="navigation"', 'div class="navbar"', 'div role="navigation"'])))
        for extra in NOTICES:
            if rng.random() < (0.6 if extra == 'div class="ad"' else 0.1):
                page.append(f"<!-- {word()} -->" + box(extra, 2, 40))
        if rng.random() < 0.2:
            page.append(form())
        shell = pick(["article", "article", "article", "main", 'div class="content"', 'div id="main-content"', 'div class="post-body"', 'main><article', 'div class="entry"'])
        page.append(f"<{shell}>")
        if rng.random() < 0.9:
            page.append(f"<h1>{block(title, 1)}</h1>")
        for _ in range(rng.randint(1, 9)):
            kind = rng.random()
            body = sentence(1, 60) if rng.random() < 0.85 else sentence(60, 200)
            if kind < 0.55:
                page.append(f"<p>{block(body, 1)}</p>")
            elif kind < 0.7:
                page.append(f"<p><b>{block(body, 1)}<br>")
            elif kind < 0.78:
                page.append(f'<{pick(["h2", "h3"])}>{block(sentence(1, 8), 1)}</h2>')
            elif kind < 0.86:
                page.append("<ul>" + "".join(f"<li>{block(sentence(1, 20), 1)}</li>" for _ in range(rng.randint(1, 4))) + "</ul>")
            elif kind < 0.9:
                page.append(f"<blockquote>{block(body, 1)}</blockquote>")
            elif kind < 0.93:
                shape = rng.randrange(3)  # a section, a table row, or preformatted text
                if shape == 0:
                    page.append(f"<section><h2>{block(sentence(1, 8), 1)}</h2><p>{block(body, 1)}</p></section>")
                elif shape == 1:
                    page.append(f"<table><tr><td>{block(sentence(1, 6), 1)}</td><td>{block(sentence(1, 6), 1)}</td></tr></table>")
                else:
                    page.append(f"<pre>{block(body, 1)}</pre>")
            elif rng.random() < 0.6:
                page.append(form() if rng.random() < 0.3 else box(pick(['div class="ad"', 'aside class="related"', "aside", 'div class="share"', 'div class="advert"', 'div class="newsletter"']), 2, 20))
            else:
                page.append(f"<div>{block(body, 1)}</div>")
        page += [f"</{t}>" for t in reversed(re.findall(r"(?:^|<)(\w+)", shell))]
        if rng.random() < 0.35:
            page.append(comments())
        if rng.random() < 0.3:
            shape = pick(["aside", 'aside class="sidebar"', 'div class="sidebar"', 'div id="sidebar"', 'aside class="related"', 'div class="related"', 'div class="widget"', 'section class="sidebar"'])
            page.append(box(shape) if rng.random() < 0.5 else f"<{shape}><p>{block(sentence(2, 30), 0)}</p></{shape.split()[0]}>")
        if rng.random() < 0.15:
            page.append(form())
        if rng.random() < 0.9:
            tag = pick(["footer", "footer", "footer", 'div class="footer"', 'div id="footer"'])
            page.append(box(tag, 2, 25) if rng.random() < 0.5 else f"<{tag}>{block('© ' + word() + '.example · ' + sentence(2, 20), 0)}</{tag.split()[0]}>")
        if rng.random() < 0.9:
            page.append("</body></html>")
        out.append(("".join(page), blocks))
    return out


def training_set(pages: list[tuple[str, list[tuple[str, int]]]]) -> list[tuple[list[Block], list[int]]]:
    out = []
    for page, marked in pages:
        blocks = leaf_blocks(page)
        if [b[1] for b in blocks] == [t for t, _ in marked]:
            out.append((blocks, [y for _, y in marked]))
    return out


@cache
def trained(count: int = 400, seed: int = 5) -> Crf:
    return fit(training_set(labelled_pages(count, seed)))


def main_text(page: str | None, model: Crf) -> str:
    blocks = leaf_blocks(page or "")
    return "\n".join(b[1] for b, y in zip(blocks, model.decode(blocks), strict=True) if y)


def extract(pages: DataFrame, model: Crf | None = None, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """page_id, url, text, n_chars of every row: the blocks labelled content, joined by line breaks.

    A null or empty page has the empty text. Each row stands alone, so ties, repeated rows, empty tables
    and further columns need no rule; pages of any length are read whole, once. A tag that the page's end
    cuts off is markup.
    """
    model = model or trained()
    fields = [T.StructField("page_id", pages.schema[key].dataType), T.StructField("url", T.StringType()), T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())]
    schema = T.StructType(fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for start in range(0, batch.num_rows, 500):
                part = batch.slice(start, 500)
                texts = [main_text(v.as_py(), model) for v in part.column(2)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=schema.names)

    return pages.select(key, url, html).mapInArrow(run, schema)
