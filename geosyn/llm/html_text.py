"""Main text of web pages by a linear-chain conditional random field over the leaf blocks of the page.

Contract of :func:`extract`
    * a block is the text between two block-level tags; scripts, styles, comments, the head and other unseen elements are no text;
    * character references are decoded, white space inside a block becomes one space, blocks are trimmed, empty ones dropped;
    * blocks that the field labels as main are joined in page order by two line breaks; nothing is cut or capped;
    * null or empty html: empty text; html without tags is one block; repeated rows get equal texts; broken markup (unclosed, stray or
      misnested tags) is read the way browsers recover from it; an empty table gives an empty result; other columns are ignored.

Model. A block's features are its tag, ancestors' tags, class and id words and roles, its length, link share, punctuation and place; neighbouring labels
have a weight that depends on whether the blocks share a parent. Weights are trained on labelled pages by gradient steps on the
log-likelihood (forward-backward), and pages are decoded by Viterbi. Labelled pages come from :func:`labelled_pages`, which builds sites of many layouts
with known main blocks; :func:`train` takes any other (html, labels) pairs as well.

Scale: one pass without a shuffle; a page is one row, its blocks stay in its task.
"""

from __future__ import annotations

import html as html_lib
import math
import random
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from geosyn.llm.by_value import Kept, sent

#: Element kinds of HTML.
BLOCK = frozenset("address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre search section select summary table tbody td tfoot th thead title tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
UNSEEN = "script|style|noscript|template|svg|iframe|object|canvas|math|audio|video|textarea"
CLOSES = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
LISTS = frozenset("ul ol menu dl table select body article section div aside nav main".split())
_ATTRS = r"(?:[^>\"']++|\"[^\"]*\"|'[^']*')*+"
#: The head ends at its end tag or, where that is left out, at the first thing that cannot be in a head.
_HEAD = r"<head(?=[\s/>])" + _ATTRS + r">(?:\s++|<!--.*?(?:-->|\Z)|<![^>-][^>]*>|" + "|".join(rf"<{t}(?=[\s/>])" + _ATTRS + rf">.*?(?:</{t}\s*>|\Z)" for t in "script style noscript template title noframes".split()) + r"|</?(?:meta|link|base|basefont|bgsound)(?=[\s/>])" + _ATTRS + r">)*+(?:</head\s*>)?"
#: Foreign elements that close themselves; a slash at the end of an unquoted value belongs to the value.
_SELF_CLOSED = r"<(?:svg|math)(?=[\s/])(?:\s++|/(?!>)|[^\s\"'>/=]++(?:\s*+=\s*+(?:\"[^\"]*\"|'[^']*'|[^\s\"'>]++))?)*+/>"
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|" + _HEAD + "|" + _SELF_CLOSED + r"|<!\[CDATA\[(?P<cdata>.*?)(?:\]\]>|\Z)|<(?P<dead>" + UNSEEN + r")(?=[\s/>])(?:[^>\"']++|\"[^\"]*\"|'[^']*')*+>.*?(?:</(?P=dead)\s*>|\Z)|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attrs>(?:[^>\"']++|\"[^\"]*\"|'[^']*')*+)>|<(?P<end2>/?)(?P<tag2>[a-zA-Z][^\s/>]*)(?P<attrs2>[^>]*)>|<[!?/][^>]*>|(?P<text>[^<]+|<)", re.S | re.I)
ATTR = re.compile(r"\b(class|id|role|hidden|style|aria-label)\b(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
WORD = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|[0-9]+")
HINTS = {
    "rights": re.compile(r"©|\(c\)|copyright|all rights reserved|tous droits|alle rechte|derechos", re.I),
    "notice": re.compile(r"\bcookies?\b|consent|gdpr|privacy|datenschutz|accept all", re.I),
    "call": re.compile(r"subscribe|newsletter|sign ?up|log ?in|register|share (?:this|on)|follow us|read more|advert|sponsored|promot", re.I),
    "reply": re.compile(r"\breply\b|\bcomments?\b|\bsays:|\bposted by\b|\bago\b", re.I),
}


class Block:
    __slots__ = ("text", "path", "parent", "links", "tag")

    def __init__(self, text: str, path: tuple, parent: int, links: int, tag: str):
        self.text, self.path, self.parent, self.links, self.tag = text, path, parent, links, tag


def _marks(attrs: str) -> tuple[str, ...]:
    """Words of class, id, role and label of one element."""
    out = []
    for m in ATTR.finditer(attrs):
        kind, value = m[1].lower(), m[2] or m[3] or m[4] or ""
        if kind == "hidden":
            out.append("!hidden")
        elif kind == "style":
            if re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
                out.append("!hidden")
        elif kind == "role":
            out.append("role=" + value.lower())
        else:
            out += [w.lower() for w in WORD.findall(value)]
    return tuple(out)


def leaf_blocks(page: str | None) -> list[Block]:
    out: list[Block] = []
    stack: list[tuple[str, tuple[str, ...], int]] = []  # tag, marks, number
    buf: list[str] = []
    links, in_link, number = 0, 0, 0

    def flush() -> None:
        nonlocal buf, links
        if buf:
            text = " ".join(html_lib.unescape("".join(buf)).split())
            if text:
                out.append(Block(text, tuple((t, m) for t, m, _ in stack), stack[-1][2] if stack else 0, links, stack[-1][0] if stack else ""))
            buf, links = [], 0

    for m in TOKEN.finditer(page or ""):
        text = m["text"] or m["cdata"]
        if text:
            buf.append(text)
            if in_link:
                links += len(text)
            continue
        tag = m["tag"] or m["tag2"]
        if not tag:
            if m["dead"] and m["dead"].lower() == "textarea":
                flush()
            continue
        tag, end = tag.lower(), m["end"] or m["end2"]
        if tag not in BLOCK:
            if tag == "a":
                in_link = 0 if end else 1
            elif tag == "br":
                buf.append("\n")
            elif tag == "ins" and not end and "ads" in (m["attrs"] or ""):
                flush()
            continue
        flush()
        in_link = 0
        if end:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    del stack[k:]
                    break
                if stack[k][0] in ("body", "html") and tag not in ("body", "html"):
                    break
            continue
        if tag in VOID or tag in ("html", "body"):
            if tag == "body" and not stack:
                stack.append(("body", _marks(m["attrs"] or m["attrs2"] or ""), 0))
            continue
        if stack and stack[-1][0] == "p":
            stack.pop()  # a paragraph ends where the next block starts
        if tag in CLOSES:
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] in CLOSES[tag]:
                    del stack[k:]
                    break
                if stack[k][0] in LISTS:
                    break
        elif tag[0] == "h" and tag[1:].isdigit() and stack and stack[-1][0][0] == "h" and stack[-1][0][1:].isdigit():
            stack.pop()
        number += 1
        stack.append((tag, _marks(m["attrs"] or m["attrs2"] or ""), number))
    flush()
    return out


_PATHS = Kept()


def _path_features(path: tuple) -> tuple[str, ...]:
    if path not in _PATHS:
        if len(_PATHS) >= 20_000:
            _PATHS.clear()
        _PATHS[path] = _features_of_path(path)
    return _PATHS[path]


def _features_of_path(path: tuple) -> tuple[str, ...]:
    out = set()
    tags = [t for t, _ in path]
    for t, marks in path:
        out.add("in:" + t)
        for w in marks:
            out.add("mark:" + w)
            if w.startswith(("ad", "promo", "spons", "banner")):
                out.add("kind:ad")
            if w.startswith(("nav", "menu", "crumb", "breadcrumb")):
                out.add("kind:nav")
            if w.startswith(("comment", "disqus", "repl", "respond")):
                out.add("kind:comment")
            if w.startswith(("cookie", "consent", "gdpr", "notice", "alert", "popup", "modal")):
                out.add("kind:notice")
            if w.startswith(("side", "widget", "related", "recommend", "trend")):
                out.add("kind:side")
            if w.startswith(("foot", "copyright", "legal")):
                out.add("kind:foot")
            if w.startswith(("share", "social", "newsletter", "subscri", "signup", "login", "search")):
                out.add("kind:call")
            if w in ("content", "article", "post", "entry", "story", "body", "main", "text"):
                out.add("kind:main")
    inner = next((t for t in reversed(tags) if t in ("article", "main", "nav", "header", "footer", "aside", "form", "section", "dialog")), "none")
    out.add("inner:" + inner)
    if "article" in tags and "header" in tags and tags.index("article") < tags.index("header"):
        out.add("header-in-article")
        out.discard("in:header")
        out.discard("inner:header")
    return tuple(sorted(out))


def _size(n: int, steps: tuple[int, ...]) -> int:
    return sum(n >= s for s in steps)


def block_features(blocks: list[Block]) -> list[list[str]]:
    out = []
    total = len(blocks)
    first_h1 = next((k for k, b in enumerate(blocks) if b.tag == "h1"), None)
    for k, b in enumerate(blocks):
        text, n = b.text, len(b.text)
        share = b.links / max(1, n)
        words = text.count(" ") + 1
        f = ["bias", "tag:" + b.tag, f"words:{_size(words, (3, 6, 11, 21, 41))}", f"links:{_size(int(share * 100), (1, 30, 70))}", *_path_features(b.path)]
        f.append("stop" if text[-1] in ".!?…:;\"”»)" else "no-stop")
        if first_h1 is not None:
            f.append("after-h1" if k >= first_h1 else "before-h1")
        f.append(f"place:{_size(100 * k // max(1, total), (10, 90))}")
        if n < 400:
            f += ["says:" + name for name, p in HINTS.items() if p.search(text)]
        out.append(f)
    return out


class Field:
    """Two labels (0: other, 1: main). ``step``: log-weights [same parent][left label][right label]."""

    def __init__(self, names: list[str]):
        self.index = {f: k for k, f in enumerate(names)}
        self.weight = np.zeros(len(names))
        self.step = np.zeros((2, 2, 2))

    def unary(self, features: list[list[str]]) -> list[float]:
        get, w = self.index.get, self.weight.tolist()
        return [sum([w[i] for i in map(get, f) if i is not None]) for f in features]

    def decode(self, blocks: list[Block]) -> list[bool]:
        """Viterbi."""
        u = self.unary(block_features(blocks))
        if not u:
            return []
        step = self.step.tolist()
        best, back = (0.0, u[0]), []
        for k in range(1, len(u)):
            s = step[blocks[k].parent == blocks[k - 1].parent]
            a0, a1 = best[0] + s[0][0], best[1] + s[1][0]
            b0, b1 = best[0] + s[0][1], best[1] + s[1][1]
            back.append((a1 > a0, b1 > b0))
            best = (a1 if a1 > a0 else a0, (b1 if b1 > b0 else b0) + u[k])
        label = best[1] > best[0]
        out = [label]
        for p in reversed(back):
            label = p[label]
            out.append(label)
        return out[::-1]


def train(pages: list[tuple[str, list[int]]], epochs: int = 14, ridge: float = 2e-4, seed: int = 3) -> Field:
    """pages: (html, a label for each leaf block)."""
    seqs, counts = [], {}
    for page, labels in pages:
        blocks = leaf_blocks(page)
        assert len(blocks) == len(labels), (len(blocks), len(labels), page[:200])
        feats = block_features(blocks)
        for f in feats:
            for name in f:
                counts[name] = counts.get(name, 0) + 1
        seqs.append((blocks, feats, labels))
    field = Field(sorted(n for n, c in counts.items() if c >= 3))
    data = [([np.array([field.index[n] for n in f if n in field.index], np.int64) for f in feats], np.array([b.parent == p.parent for p, b in zip(blocks, blocks[1:])], np.int64), np.array(labels)) for blocks, feats, labels in seqs if labels]
    g2w, g2s = np.full(len(field.weight), 1e-6), np.full((2, 2, 2), 1e-6)
    order = list(range(len(data)))
    rng = random.Random(seed)
    for _ in range(epochs):
        rng.shuffle(order)
        for d in order:
            feats, same, y = data[d]
            n = len(feats)
            u = np.array([field.weight[i].sum() for i in feats])
            # forward-backward in log space on two labels
            fwd, bwd = np.zeros((n, 2)), np.zeros((n, 2))
            fwd[0] = (0, u[0])
            for k in range(1, n):
                s = field.step[same[k - 1]]
                fwd[k] = np.logaddexp(fwd[k - 1, 0] + s[0], fwd[k - 1, 1] + s[1]) + (0, u[k])
            for k in range(n - 2, -1, -1):
                s = field.step[same[k]]
                nxt = bwd[k + 1] + (0, u[k + 1])
                bwd[k] = np.logaddexp(s[:, 0] + nxt[0], s[:, 1] + nxt[1])
            z = np.logaddexp(fwd[-1, 0], fwd[-1, 1])
            p1 = np.exp(fwd[:, 1] + bwd[:, 1] - z)
            grad = np.zeros_like(field.weight)
            for i, e in zip(feats, p1 - y):
                grad[i] += e
            grad = grad / n + ridge * field.weight
            gs = ridge * field.step.copy()
            for k in range(1, n):
                s = field.step[same[k - 1]]
                pair = np.exp(fwd[k - 1][:, None] + s + (bwd[k] + (0, u[k]))[None, :] - z)
                pair[y[k - 1], y[k]] -= 1
                gs[same[k - 1]] += pair / n
            g2w += grad**2
            g2s += gs**2
            field.weight -= 0.3 * grad / np.sqrt(g2w)
            field.step -= 0.3 * gs / np.sqrt(g2s)
    return field


def labelled_pages(count: int = 260, seed: int = 8) -> list[tuple[str, list[int]]]:
    """Pages of many layouts in pseudo-words of several alphabets, with the label of every leaf block."""
    rng = random.Random(seed)
    syllables = ["an er on the ti re in en or al ing st".split(), "der en ge ung sch ein ver ich zu heit".split(), "le la que tion ré ê ou pa eux ment".split(), "el os ción que ra la ñ ar ado por".split()]
    out = []
    for _ in range(count):
        syl = rng.choice(syllables)
        word = lambda: "".join(rng.choice(syl) for _ in range(rng.randint(1, 4)))
        words = lambda a, b: " ".join(word() for _ in range(rng.randint(a, b)))
        sentence = lambda: words(4, 22).capitalize() + rng.choice("....!?")
        para = lambda: " ".join(sentence() for _ in range(rng.randint(1, 6)))
        parts: list[str] = []
        labels: list[int] = []

        def block(tag: str, text: str, main: int, attrs: str = "") -> str:
            labels.append(main)
            return f"<{tag}{attrs}>{text}</{tag}>"

        def listed(n: int, main: int, link: bool) -> str:
            return "<ul>" + "".join(block("li", f'<a href="/{word()}">{words(1, 4)}</a>' if link else words(2, 14), main) for _ in range(n)) + "</ul>"

        def shell(tag_attrs: str, inner) -> str:
            tag = tag_attrs.split()[0]
            return f"<{tag_attrs}>" + inner() + f"</{tag}>"

        def ad() -> str:
            at = rng.choice(['div class="ad"', 'div class="advert banner"', 'div id="ad-top"', 'aside class="sponsored"', 'div class="promo-box"', 'div class="ads"'])
            return shell(at, lambda: block("p", sentence(), 0) if rng.random() < 0.3 else _bare(rng.choice([sentence(), words(2, 8)])))

        def _bare(text: str) -> str:
            labels.append(0)
            return text

        def nav() -> str:
            at = rng.choice(["nav", "nav", 'div class="menu"', 'div id="navigation"', 'ul class="nav"', 'div role="navigation"', 'div class="breadcrumbs"'])
            return shell(at, lambda: "".join(block("li", f'<a href="/{word()}">{words(1, 3)}</a>', 0) for _ in range(rng.randint(2, 9)))) if at.startswith("ul") else shell(at, lambda: listed(rng.randint(2, 9), 0, True))

        def header() -> str:
            at = rng.choice(["header", 'header class="site-header"', 'div id="header"', 'div class="masthead"', 'div role="banner"'])
            return shell(at, lambda: block(rng.choice(["p", "div", "h1" if rng.random() < 0.2 else "div"]), words(1, 7), 0) + (nav() if rng.random() < 0.3 else "") + (form() if rng.random() < 0.3 else ""))

        def form() -> str:
            at = rng.choice(["form", 'form class="search"', 'form class="newsletter" action="/s"', 'form id="login"'])
            return shell(at, lambda: block("label" if False else "p", words(1, 6), 0) + "<input type=text>" + block("button", words(1, 2), 0))

        def notice() -> str:
            at = rng.choice(['div id="cookie-notice"', 'div class="cookie-banner"', 'div class="notice"', 'div role="dialog" class="consent"', 'div class="alert"', 'div class="gdpr popup"'])
            return shell(at, lambda: block("p", rng.choice(["We use cookies. ", "This site uses cookies ", ""]) + sentence(), 0) + (block("button", "OK", 0) if rng.random() < 0.5 else ""))

        def sidebar() -> str:
            at = rng.choice(["aside", 'aside class="sidebar"', 'div class="sidebar"', 'div id="right"', 'div class="widget related"', 'section class="related"'])
            return shell(at, lambda: block("h3", words(1, 3), 0) + (listed(rng.randint(2, 6), 0, True) if rng.random() < 0.6 else block("p", para(), 0)))

        def footer() -> str:
            at = rng.choice(["footer", "footer", 'div id="footer"', 'div class="site-footer"', 'div role="contentinfo"'])
            return shell(at, lambda: (listed(rng.randint(2, 5), 0, True) if rng.random() < 0.3 else "") + rng.choice([lambda: block("p", f"&copy; 20{rng.randint(10, 30)} {words(1, 4)}. {sentence()}", 0), lambda: _bare(f"&copy; {word()}.example &middot; {para()}")])())

        def comments() -> str:
            at = rng.choice(['div id="comments"', 'section class="comments"', 'div class="comment-list"', 'ol class="commentlist"', 'div class="user-comments"', 'div id="disqus_thread"', 'div class="responses"'])
            one = lambda: block("p", f"{word()} says: {words(1, 4)}", 0) + block("p", para(), 0)
            return shell(at, lambda: (block("h3", f"{rng.randint(1, 90)} comments", 0) if rng.random() < 0.6 else "") + "".join(f'<div class="comment">{one()}</div>' if rng.random() < 0.5 else one() for _ in range(rng.randint(1, 5))))

        def main() -> str:
            at = rng.choice(["article", "article", "article", "main", 'div class="article"', 'div id="content"', 'div class="post-content"', 'div class="entry"', "section", 'div class="story-body"', 'div role="main"', "div", 'td class="content"'])

            def body() -> str:
                got = []
                if rng.random() < 0.85:
                    title = block("h1", words(3, 11).capitalize(), 1)
                    got.append(f"<header>{title}</header>" if rng.random() < 0.15 else title)
                for _ in range(rng.randint(1, 9)):
                    r = rng.random()
                    if r < 0.55:
                        got.append(block("p", para(), 1))
                    elif r < 0.63:
                        labels.append(1)
                        got.append(f"<p><b>{para()}<br>")  # never closed
                    elif r < 0.70:
                        got.append(block("h2", words(2, 8), 1))
                    elif r < 0.76:
                        got.append(listed(rng.randint(2, 5), 1, False))
                    elif r < 0.80:
                        got.append("<blockquote>" + block("p", para(), 1) + "</blockquote>")
                    elif r < 0.83:
                        got.append(block("pre", words(3, 12), 1))
                    elif r < 0.86:
                        got.append("<figure><img src=x>" + block("figcaption", sentence(), 1) + "</figure>")
                    elif r < 0.89:
                        got.append("<table>" + "".join("<tr>" + block("td", words(1, 5), 1) + block("td", str(rng.randint(1, 999)), 1) + "</tr>" for _ in range(rng.randint(1, 3))) + "</table>")
                    elif r < 0.93:
                        got.append(block("p", f'{words(2, 9)} <a href="/{word()}">{words(1, 3)}</a> {words(2, 9)}.', 1))
                    elif r < 0.95:
                        got.append(ad())
                    elif r < 0.965:
                        got.append(form())
                    elif r < 0.98:
                        got.append('<div class="share">' + block("p", f"<a href=#>{words(1, 3)}</a>", 0) + "</div>")
                    else:
                        got.append(sidebar())
                return "".join(got)

            inner = shell(at, body)
            return inner if rng.random() < 0.7 else f'<div class="{rng.choice(["container", "wrap", "row", "page"])}">{inner}</div>'

        before = [f for f, p in ((header, 0.6), (nav, 0.7), (notice, 0.35), (ad, 0.5), (form, 0.15)) if rng.random() < p]
        rng.shuffle(before)
        after = [f for f, p in ((comments, 0.4), (sidebar, 0.5), (ad, 0.3), (form, 0.15), (notice, 0.2)) if rng.random() < p]
        rng.shuffle(after)
        if rng.random() < 0.2:
            before.append(sidebar)
        for f in [*before, main, *after, *([footer] if rng.random() < 0.85 else [])]:
            parts.append(f())
        page = f"<!DOCTYPE html><html><head><title>{words(2, 8)}</title><style>p{{}}</style></head><body><script>var a='</p>'</script>{''.join(parts)}" + ("</body></html>" if rng.random() < 0.9 else "")
        out.append((page, labels))
    return out


@lru_cache(maxsize=1)
def default_field() -> Field:
    return train(labelled_pages())


def main_text(page: str | None, field: Field) -> str:
    blocks = leaf_blocks(page)
    return "\n\n".join(b.text for b, keep in zip(blocks, field.decode(blocks)) if keep)


def extract(pages: DataFrame, keep: list[str], html_col: str = "html", field: Field | None = None) -> DataFrame:
    """The kept columns, text and n_chars for every page."""
    unpack = sent(pages.sparkSession, field or default_field())  # a few hundred weights
    src = pages.select(*keep, F.col(html_col).cast("string").alias("__html"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = unpack()
        for b in batches:
            for a in range(0, b.num_rows, 256):
                part = b.slice(a, 256)
                texts = [main_text(t.as_py(), f) for t in part.column(len(keep))]
                yield pa.RecordBatch.from_arrays([*part.columns[: len(keep)], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=[*keep, "text", "n_chars"])

    return src.mapInArrow(run, T.StructType([*(src.schema[c] for c in keep), T.StructField("text", T.StringType()), T.StructField("n_chars", T.LongType())]))
