"""Main text of web pages by a linear-chain CRF over DOM leaf blocks.

A page is read into leaf blocks: the text between block-level tags, with the
names, classes and ids of its ancestors. A two-label CRF with features of
ancestors and text is trained on generated labelled pages of many layouts and
decoded by Viterbi; the blocks it labels as main are the text. Scripts, styles
and other elements without readable text are never blocks. Runs as an Arrow map,
one page at a time: no shuffle.

The reader goes forward once: what it asks of the open elements is kept up to
date, so deep, unclosed and unmatched markup takes linear time and memory.

Edge cases: null and empty pages give an empty text; broken markup is read as far
as it goes, with unclosed elements left open, but a head ends at the first tag or
text that cannot stand in it, and a tag that is never closed is text; pages without
a key, repeated rows and rows that share a key give a result each; columns of the
input, whatever their names, are kept but for the markup and ``text``; an empty table
gives an empty result.
"""

from __future__ import annotations

import html
import re
from collections import Counter
from functools import lru_cache
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import StringType, StructType

from .common import pieces

TAG = re.compile(r"<(/?)([a-zA-Z][a-zA-Z0-9:-]*)")
QUOTE_OR_END = re.compile(r"[>\"']")
NAMED = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
WORD = re.compile(r"[a-z]+")

# Fixed lists of HTML elements.
SILENT = frozenset("script style noscript template head title textarea select option svg math iframe object canvas audio video datalist".split())
RAW = frozenset("script style textarea title noscript iframe template".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "html body address article aside blockquote button caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr label legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
#: What may stand in a head; any other tag ends one that is still open.
IN_HEAD = frozenset("html head title meta link base basefont bgsound script style noscript noframes template".split())
P = frozenset(["p"])
CLOSES = {"li": {"li", "p"}, "dt": {"dt", "dd", "p"}, "dd": {"dt", "dd", "p"}, "tr": {"tr", "td", "th", "p"}, "td": {"td", "th", "p"}, "th": {"td", "th", "p"}}
ENDS_P = BLOCK - {"button", "label", "html", "body", "caption", "legend", "summary", "td", "th", "tr", "tbody", "thead", "tfoot"}


class Node:
    """An open block element. ``own`` are the names of its path's features that no ancestor has, so that a path costs what it adds and not its depth."""

    __slots__ = ("parent", "tag", "own", "score")

    def __init__(self, parent, tag, own):
        self.parent, self.tag, self.own, self.score = parent, tag, own, None


class Open:
    """The open elements of a page, with what is asked of them at each tag kept up to date: no question walks the whole stack."""

    def __init__(self):
        self.stack: list[tuple[str, Node | None, tuple[str, ...]]] = []
        self.tags, self.names = Counter(), Counter()
        self.blocks: list[int] = []  # places of the block elements
        self.node: Node | None = None
        self.silent = 0

    def push(self, tag: str, words: tuple[str, ...]) -> None:
        names = ()
        if tag in BLOCK:
            names = tuple(dict.fromkeys(["in:" + tag, *("cls:" + w for w in words)]))
            self.node = Node(self.node, tag, tuple(n for n in names if not self.names[n]))
            self.names.update(names)
            self.blocks.append(len(self.stack))
        self.stack.append((tag, self.node, names))
        self.tags[tag] += 1
        self.silent += tag in SILENT

    def pop(self, to: int) -> bool:
        """Close all elements from a place on; whether a block was among them."""
        any_block = False
        while len(self.stack) > to:
            tag, node, names = self.stack.pop()
            self.tags[tag] -= 1
            self.silent -= tag in SILENT
            if tag in BLOCK:
                any_block, self.node = True, node.parent
                self.blocks.pop()
                for n in names:
                    self.names[n] -= 1
                    if not self.names[n]:
                        del self.names[n]
        return any_block

    def place(self, tag: str) -> int:
        """The innermost open element of this tag, which there is; what lies above it is about to be closed."""
        at = len(self.stack) - 1
        while self.stack[at][0] != tag:
            at -= 1
        return at

    def top_block(self) -> str | None:
        return self.stack[self.blocks[-1]][0] if self.blocks else None


def tag_end(page: str, at: int, budget: list[int]) -> int:
    """Where the tag whose name ends at ``at`` is closed, or -1: the first > outside quotes, and else the first. ``budget`` bounds what is read in vain."""
    plain = page.find(">", at)
    if plain < 0 or budget[0] <= 0:
        return plain
    i = at
    while (m := QUOTE_OR_END.search(page, i)) and m.start() <= plain:
        i = m.start()
        if page[i] == ">":
            return i
        close = page.find(page[i], i + 1)
        budget[0] -= 0 if 0 <= close <= plain else (len(page) if close < 0 else close) - plain
        if close < 0:
            return plain
        i = close + 1
        if close > plain:
            plain = page.find(">", i)
            if plain < 0:
                return page.find(">", at)
        if budget[0] <= 0:
            return page.find(">", at)
    return plain


def blocks(page: str | None) -> list[dict]:
    """Leaf blocks in page order: text, node of the path, and the share of its characters in links."""
    found: list[dict] = []
    parts: list[str] = []
    linked, held = 0, Open()
    page, at = page or "", 0
    budget, size = [4 * len(page)], len(page)

    def flush():
        nonlocal linked
        text = " ".join("".join(parts).split())
        if text:
            found.append({"text": text, "node": held.node, "linked": min(1.0, linked / len(text))})
        parts.clear()
        linked = 0

    def say(text: str):
        nonlocal linked
        if held.stack and held.stack[-1][0] == "head" and text.strip():
            held.pop(len(held.stack) - 1)
        if not held.silent:
            text = html.unescape(text)
            parts.append(text)
            linked += len(text) if held.tags["a"] > 0 else 0

    while at < size:
        mark = page.find("<", at)
        if mark != at:
            end = size if mark < 0 else mark
            say(page[at:end])
            at = end
            continue
        if page.startswith("<!--", at):
            end = page.find("-->", at + 4)
            at = size if end < 0 else end + 3
            continue
        if page.startswith("<![CDATA[", at):
            end = page.find("]]>", at)
            say(page[at + 9 : size if end < 0 else end])
            at = size if end < 0 else end + 3
            continue
        m = TAG.match(page, at)
        end = tag_end(page, m.end(), budget) if m else page.find(">", at) if page[at + 1 : at + 2] in ("!", "?") else -1
        if end < 0:
            # No tag, or none of the tags from here on is closed: the sign is text.
            stop = at + 1 if m is None and page[at + 1 : at + 2] not in ("!", "?") else size
            say(page[at:stop])
            at = stop
            continue
        at = end + 1
        if not m:
            continue
        tag, attrs = m[2].lower(), page[m.end() : end]
        if m[1]:
            if held.tags[tag]:
                to = held.place(tag)
                if held.blocks and held.blocks[-1] >= to:
                    flush()
                held.pop(to)
            continue
        if held.tags["head"] and tag not in IN_HEAD and not held.tags["template"] and not held.tags["noscript"]:
            held.pop(held.place("head"))
        if tag == "br":
            parts.append(" ")
        if tag in VOID:
            if tag in BLOCK:
                flush()
            continue
        if tag in BLOCK:
            flush()
            shut = CLOSES.get(tag, P if tag in ENDS_P else frozenset())
            while held.top_block() in shut:
                held.pop(held.blocks[-1])
        if attrs.endswith("/") and tag in ("svg", "path", "circle", "rect"):
            continue
        held.push(tag, tuple(w for n in NAMED.finditer(attrs) for w in WORD.findall((n[2] or n[3] or n[4] or "").lower())))
        if tag in RAW:
            raw = re.compile(rf"</{tag}\b", re.I).search(page, at)
            at = raw.start() if raw else size
    flush()
    return found


WIDTH = 4096


@lru_cache(1 << 16)
def slot(name: str) -> int:
    return crc32(name.encode()) % WIDTH


def own_names(found: list[dict], i: int) -> list[str]:
    """Features of a block beside those of its path."""
    b = found[i]
    text = b["text"]
    words = text.count(" ") + 1
    return [
        "tag:" + (b["node"].tag if b["node"] else "none"), f"len:{min(7, len(text).bit_length() // 1)}", f"words:{min(6, words.bit_length())}", f"link:{int(b['linked'] * 4)}",
        f"stop:{text[-1] in '.!?:;'}:{words > 8}", f"mark:{'©' in text}", f"place:{min(3, i)}:{min(3, len(found) - 1 - i)}", "bias",
    ]


def features(found: list[dict]) -> list[list[int]]:
    """Hashed features of each block, as lists; for training."""
    out = []
    for i, b in enumerate(found):
        names, node = own_names(found, i), b["node"]
        while node:
            names, node = [*node.own, *names], node.parent
        out.append([slot(n) for n in names])
    return out


def emissions(found: list[dict], weights: np.ndarray) -> np.ndarray:
    """(blocks, 2): the sums of the features' weights; those of a path are added up once for each of its elements."""
    out, table = np.empty((len(found), 2)), {}
    for i, b in enumerate(found):
        todo, node = [], b["node"]
        while node and node.score is None:
            todo.append(node)
            node = node.parent
        for node in reversed(todo):
            node.score = weights[[slot(n) for n in node.own]].sum(0) + (node.parent.score if node.parent else 0.0)
        names = tuple(own_names(found, i))
        if names not in table:
            table[names] = weights[[slot(n) for n in names]].sum(0)
        out[i] = table[names] + (b["node"].score if b["node"] else 0.0)
    return out


def path_scores(emit: np.ndarray, trans: np.ndarray) -> list[int]:
    """Viterbi over two labels."""
    back, best = [], emit[0]
    for e in emit[1:]:
        ways = best[:, None] + trans
        back.append(ways.argmax(0))
        best = ways.max(0) + e
    at = int(best.argmax())
    labels = [at]
    for b in reversed(back):
        at = int(b[at])
        labels.append(at)
    return labels[::-1]


# Generated labelled pages.

_PARTS = "ba lo mi ren tas ko fel gor un shi vor dal pem qui zan er tion est al ous ment ig che ra".split()
_MAIN = [[("article", "")], [("main", ""), ("article", "")], [("div", 'id="content"'), ("div", 'class="post-body"')], [("main", 'role="main"')], [("div", 'class="article-content"')], [("div", 'class="page"'), ("section", 'class="entry"')], [("div", 'class="wrapper"'), ("article", 'class="story"')]]
_SIDE = {
    "nav": [("nav", ""), ("div", 'class="menu"'), ("ul", 'class="nav-links"'), ("div", 'id="navigation"'), ("div", 'class="breadcrumb"'), ("nav", 'class="toc"')],
    "header": [("header", ""), ("div", 'class="site-header"'), ("div", 'id="masthead"'), ("div", 'class="topbar"')],
    "footer": [("footer", ""), ("div", 'class="footer"'), ("div", 'id="site-footer"'), ("div", 'class="copyright"')],
    "aside": [("aside", ""), ("div", 'class="sidebar"'), ("div", 'id="right-rail"'), ("aside", 'class="related"'), ("section", 'class="related-posts"'), ("div", 'class="widget"'), ("div", 'class="share social"')],
    "ad": [("div", 'class="ad"'), ("div", 'class="ads banner"'), ("div", 'class="advert"'), ("section", 'class="advertisement"'), ("div", 'id="sponsored"'), ("div", 'class="promo"'), ("aside", 'class="sponsor"')],
    "notice": [("div", 'class="cookie-notice"'), ("div", 'id="cookie-banner"'), ("div", 'class="notice"'), ("div", 'class="gdpr consent"'), ("section", 'class="alert"'), ("div", 'class="popup modal"'), ("dialog", ""), ("div", 'role="alert"')],
    "form": [("form", ""), ("form", 'class="newsletter"'), ("div", 'class="subscribe"'), ("div", 'class="login-form"'), ("form", 'class="search"'), ("fieldset", "")],
    "comments": [("section", 'class="comments"'), ("div", 'id="comments"'), ("div", 'class="comment-list"'), ("ol", 'class="commentlist"'), ("div", 'class="discussion replies"'), ("section", 'id="disqus"')],
}


def labelled_page(rng) -> str:
    """Markup whose main blocks hold the mark U+E000, to be taken off when it is read."""
    word = lambda: "".join(rng.choice(_PARTS) for _ in range(rng.integers(1, 4)))
    words = lambda low, high: " ".join(word() for _ in range(rng.integers(low, high))).capitalize()
    line = lambda low, high, mark="": f"{mark}{words(low, high)}{rng.choice(['.', '.', '.', '!', '?', ''])}"

    def side(kind: str) -> str:
        tag, attrs = _SIDE[kind][rng.integers(len(_SIDE[kind]))]
        if kind == "nav" or kind in ("header", "aside", "footer") and rng.random() < 0.4:
            inner = "".join(f"<li><a href='/{word()}'>{words(1, 4)}</a></li>" for _ in range(rng.integers(2, 8)))
            inner = inner if tag in ("ul", "ol") else f"<ul>{inner}</ul>"
        elif kind == "header" and rng.random() < 0.6:
            inner = f"<h1>{words(1, 4)}" + (f"</h1><p>{line(2, 9)}</p>" if rng.random() < 0.5 else "</h1>")
        elif kind == "form":
            inner = f"<label>{words(1, 4)}</label><input type=text><p>{line(3, 12)}</p><button>{words(1, 3)}</button>"
        elif kind == "comments":
            inner = f"<h3>{words(1, 3)}</h3>" * (rng.random() < 0.5) + "".join(f"<div class='comment'><p>{line(4, 40)}</p></div>" if rng.random() < 0.6 else f"<p>{line(4, 40)}</p>" for _ in range(rng.integers(1, 5)))
        elif kind == "footer":
            inner = f"&copy; {word()}.com &middot; {line(3, 12)}" if rng.random() < 0.7 else f"<p>{line(3, 20)}</p>"
        else:
            inner = rng.choice([line(3, 14), f"<p>{line(3, 25)}</p>", f"<h3>{words(1, 4)}</h3><p>{line(4, 20)}</p>", f"<p>{line(3, 10)} <a href='#'>{words(1, 3)}</a></p>"])
        return f"<{tag} {attrs}>{inner}</{tag}>"

    def body() -> str:
        mark, out = "\ue000", []
        if rng.random() < 0.8:
            out.append(f"<h1>{mark}{words(2, 9)}</h1>")
        for _ in range(rng.integers(1, rng.choice([3, 12]))):
            if rng.random() < 0.15:
                out.append(side(rng.choice(["ad", "form", "aside", "notice", "nav"])))
            r = rng.random()
            if r < 0.62:
                out.append(f"<p>{line(3, 90, mark)}</p>")
            elif r < 0.7:
                out.append(f"<h2>{mark}{words(1, 7)}</h2>")
            elif r < 0.76:
                out.append("<ul>" + "".join(f"<li>{line(2, 14, mark)}</li>" for _ in range(rng.integers(2, 5))) + "</ul>")
            elif r < 0.8:
                out.append(f"<blockquote>{line(5, 30, mark)}</blockquote>")
            elif r < 0.84:
                out.append(f"<p>{line(1, 4, mark)}</p>")
            elif r < 0.87:
                out.append(f"<pre>{mark}{words(3, 12)}</pre>")
            elif r < 0.9:
                out.append("<table>" + "".join(f"<tr><td>{mark}{word()}</td><td>{mark}{words(1, 5)}</td></tr>" for _ in range(2)) + "</table>")
            elif r < 0.93:
                out.append(f"<figure><img src=x><figcaption>{line(3, 12, mark)}</figcaption></figure>")
            elif r < 0.955:
                out.append(f"<section><h2>{mark}{words(1, 6)}</h2>" + "".join(f"<p>{line(2, 40, mark)}</p>" for _ in range(rng.integers(1, 4))) + "</section>")
            else:
                out.append(side(rng.choice(["ad", "form", "aside", "notice", "nav"])))
        if rng.random() < 0.15:
            out.append(side("comments"))
        return "".join(out)

    wrap = _MAIN[rng.integers(len(_MAIN))]
    main = "".join(f"<{t} {a}>" for t, a in wrap) + body() + "".join(f"</{t}>" for t, _ in reversed(wrap))
    before = [side(k) for k in ("notice", "header", "nav", "ad", "form", "aside") if rng.random() < 0.45]
    after = [side(k) for k in ("comments", "aside", "ad", "form", "nav", "notice") if rng.random() < 0.4]
    rng.shuffle(after)
    rng.shuffle(before)
    foot = [side("footer")] if rng.random() < 0.85 else []
    return f"<html><head><title>{words(1, 6)}</title></head><body>{''.join(before)}{main}{''.join(after + foot)}</body></html>"


@lru_cache(2)
def train(pages: int = 700, rounds: int = 10, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(weights (WIDTH, 2), transitions (2, 2)) by AdaGrad on the CRF's log likelihood; the same for the same arguments."""
    rng = np.random.default_rng(seed)
    data = []
    for _ in range(pages):
        found = blocks(labelled_page(rng))
        gold = [int("\ue000" in b["text"]) for b in found]
        for b in found:
            b["text"] = b["text"].replace("\ue000", "") or " "
        if found:
            data.append((features(found), gold))
    weights, trans = np.zeros((WIDTH, 2)), np.zeros((2, 2))
    gw, gt = np.full_like(weights, 1e-6), np.full_like(trans, 1e-6)
    for _ in range(rounds):
        for k in rng.permutation(len(data)):
            feats, gold = data[k]
            emit = np.array([weights[f].sum(0) for f in feats])
            alpha, beta = emit.copy(), np.zeros_like(emit)
            for t in range(1, len(emit)):
                alpha[t] += np.logaddexp(alpha[t - 1, 0] + trans[0], alpha[t - 1, 1] + trans[1])
            for t in range(len(emit) - 2, -1, -1):
                nxt = emit[t + 1] + beta[t + 1]
                beta[t] = np.logaddexp(trans[:, 0] + nxt[0], trans[:, 1] + nxt[1])
            total = np.logaddexp(*alpha[-1])
            node = np.exp(alpha + beta - total)
            node[np.arange(len(gold)), gold] -= 1
            pair = np.exp(alpha[:-1, :, None] + trans + (emit[1:] + beta[1:])[:, None] - total).sum(0)
            np.add.at(pair, (gold[:-1], gold[1:]), -1)
            gt += pair**2
            trans -= 0.2 * pair / np.sqrt(gt)
            rows, step = np.concatenate(feats), np.repeat(node, [len(f) for f in feats], axis=0)
            np.add.at(gw, rows, step**2)
            np.add.at(weights, rows, -0.2 * step / np.sqrt(gw[rows]) - 1e-4 * weights[rows])
    return weights, trans


def main_text(page: str | None, weights: np.ndarray, trans: np.ndarray) -> str:
    found = blocks(page)
    if not found:
        return ""
    emit = emissions(found, weights)
    return "\n".join(b["text"] for b, y in zip(found, path_scores(emit, trans), strict=True) if y)


def extract(pages: DataFrame, key: str = "page_id", markup: str = "html", model: tuple | None = None) -> DataFrame:
    """The rows' other columns with ``text``, the main text; ``markup`` and any column ``text`` of the input go."""
    weights, trans = model or train()
    others = [c for c in pages.columns if c not in (markup, "text")]
    rows = pages.select(*[pages[c] for c in others], pages[markup].cast("string").alias("_page_markup"))

    def run(batches):
        for batch in batches:
            for part, pages in pieces(batch, len(others)):  # some rows at a time, by their size
                made = [main_text(p, weights, trans) for p in pages]
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(made, pa.string())], names=[*others, "text"])

    return rows.mapInArrow(run, StructType([*rows.schema.fields[:-1]]).add("text", StringType()))
