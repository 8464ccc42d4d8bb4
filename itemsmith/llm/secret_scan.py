"""Secret scanning: fixed patterns plus assignment-aware lexing.

The lexer reads a text as source or configuration: it finds statements that
give a literal to a name (also in comments, over open line ends and as elements
of one line), joins adjacent and added literals, follows names that were given a
literal earlier in the text, and scores each value by the words of its target
name and by its own shape. A value is a rope over its literals and its shape has
a fixed size, so constants that grow line by line take linear time. Positions
are code points, ends are exclusive. Runs as an Arrow map: each text is read
whole and by itself, so there is no shuffle and nothing grows with the table.

Names have no scopes: the last assignment above counts. Block scalars of YAML and
literals that a call returns are not followed.

Edge cases: null and empty texts have no spans; a row without a key is scanned
like any other; repeated rows and rows that share a key give a result each; extra
columns, whatever their names, stay outside; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import pieces

KINDS = ("assign", "access", "hex", "literal")

ASSIGN = re.compile(r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.A | re.I)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")  # a maximal run, so the same as taking all runs and dropping the short ones

#: What the lexer tells apart. A run of blanks is never a token.
TOKEN = re.compile(
    r"""(?P<comment>(?<!\S)(?:\#|//)(?=\s))|(?P<string>"(?:[^"\\\n]|\\.)*"|'(?:[^'\\\n]|\\.)*'|`[^`\n]*`)|(?P<arrow>:=|=>|==|!=|<=|>=)|(?P<name>[A-Za-z_$][\w$]*(?:[.-][A-Za-z_$][\w$]*)*)|(?P<bare>[0-9][\w+/.=-]*)|(?P<mark>[=:+,;{}()\[\]<>/|&])|(?P<line>\n)""",
    re.A,
)
#: Only a line with one of these can give a literal to a name.
GIVES = re.compile(r"[=:]")
NAME_WORD = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+|[0-9]+")

#: Fixed word scores: how strongly a word of the target name says that its value is secret.
SENSITIVE = {
    "password": 3, "passwd": 3, "passphrase": 3, "pwd": 3, "pass": 2, "secret": 3, "token": 2, "apikey": 3, "credential": 3, "credentials": 3,
    "auth": 2, "authorization": 2, "bearer": 3, "private": 2, "key": 1, "api": 1, "access": 1, "signing": 1, "signature": 1, "encryption": 1,
    "client": 1, "session": 1, "salt": 2, "dsn": 2, "webhook": 1, "cert": 1, "pin": 1,
}
HARMLESS = {"id", "name", "url", "path", "file", "type", "count", "length", "size", "public", "index", "label", "field", "column", "header", "format", "expiry", "ttl", "policy", "hint"}
PLACEHOLDER = re.compile(r"^(?:x+|\*+|<.*>|\$\{.*\}|\{\{.*\}\}|%\(.*|change_?me|example|none|null|true|false|todo|your[_-].*)$", re.I)


def base_spans(text: str) -> list[tuple[str, int, int]]:
    spans = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if m.end(1) - m.start(1) >= 12]
    spans += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 18]
    return spans + [("hex", m.start(), m.end()) for m in HEX.finditer(text)]


def name_score(name: str) -> int:
    words = [w.lower() for w in NAME_WORD.findall(name)]
    return sum(SENSITIVE.get(w, 0) for w in words) - 2 * sum(w in HARMLESS for w in words[-1:])


def literal_score(value: str) -> float:
    """0 for an empty or placeholder value; grows with length, mixed classes and entropy."""
    return Shape.of(value).score()


CLASSES = [re.compile(p) for p in ("[a-z]", "[A-Z]", "[0-9]", r"[^\w\s]")]
#: Buckets of the character counts (ASCII exactly, others folded into those of control characters), and characters kept of either end.
BUCKETS, ENDS = 128, 16


@dataclass(slots=True)
class Shape:
    """What the score of a value needs, in a size that does not depend on the value's."""

    size: int
    counts: np.ndarray
    blank: bool
    classes: int
    head: str
    tail: str

    @staticmethod
    def of(text: str) -> Shape:
        points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
        counts = np.bincount(np.where(points < BUCKETS, points, points % 32), minlength=BUCKETS).astype(np.float32)
        return Shape(len(text), counts, any(c.isspace() for c in text), sum(bool(p.search(text)) << i for i, p in enumerate(CLASSES)), text[:ENDS], text[-ENDS:])

    def then(self, other: Shape) -> Shape:
        """The shape of this value followed by another."""
        counts, size = self.counts + other.counts, self.size + other.size
        if size > 1 << 60:  # shares are all that matters by then
            counts, size = counts / 1024, size >> 10
        return Shape(size, counts, self.blank or other.blank, self.classes | other.classes, (self.head + other.head)[:ENDS], (self.tail + other.tail)[-ENDS:])

    def score(self) -> float:
        if self.size < 6 or self.blank:
            return 0.0
        total = float(self.counts.sum())
        if self.counts[ord("x")] + self.counts[ord("X")] == total or self.counts[ord("*")] == total:
            return 0.0
        # Longer placeholders are known by their ends.
        if PLACEHOLDER.match(self.head if self.size <= ENDS else self.head + self.tail[-min(ENDS, self.size - ENDS) :]):
            return 0.0
        held = self.counts[self.counts > 0].astype(np.float64)
        entropy = math.log2(total) - float((held * np.log2(held)).sum()) / total
        return min(self.size, 40) / 20 + entropy / 2 + self.classes.bit_count() / 2


class Value:
    """A literal of the text, or one value followed by another: a rope that shares its parts, so that no constant is ever copied."""

    __slots__ = ("text", "start", "end", "left", "right", "shape", "marked")

    def __init__(self, text=None, start=0, end=0, left=None, right=None):
        self.text, self.start, self.end, self.left, self.right, self.shape, self.marked = text, start, end, left, right, None, False

    def measured(self) -> Shape:
        """The shape, made once for each part."""
        todo = [self]
        while todo:
            v = todo[-1]
            if v.shape is None:
                if v.left is None:
                    v.shape = Shape.of(v.text)
                elif v.left.shape is None or v.right.shape is None:
                    todo += [x for x in (v.left, v.right) if x.shape is None]
                    continue
                else:
                    v.shape = v.left.shape.then(v.right.shape)
            todo.pop()
        return self.shape

    def literals(self, again: bool = True) -> list[tuple[int, int]]:
        """Spans of the distinct literals that make it up, in order. Without ``again`` those of parts that were asked for before are left out."""
        found, todo, seen = set(), [self], set()
        while todo:
            v = todo.pop()
            if id(v) in seen or v.marked and not again:
                continue
            seen.add(id(v))
            v.marked = v.marked or not again
            if v.left is None:
                found.add((v.start, v.end))
            else:
                todo += [v.left, v.right]
        return sorted(found)

    def whole(self) -> str:
        """The value as text; for short values and tests."""
        return self.text if self.left is None else self.left.whole() + self.right.whole()


def pairs(text: str):
    """(target name, value) of each assignment in order, constants propagated through names and ``+``. Names are those of the whole text: the last assignment counts."""
    known: dict[str, Value] = {}
    for start, end in statements(text):
        kinds, words, places = [], [], []
        for m in TOKEN.finditer(text, start, end):
            kinds.append(m.lastgroup)  # a comment's mark gives nothing a value; what follows it is read as well
            words.append(m.group())
            places.append(m.start())
        i, stop = 0, len(kinds)
        while i < stop - 1:
            kind = kinds[i]
            quoted = kind == "string" and words[i + 1] == ":"
            if (kind == "name" or quoted) and words[i + 1] in GIVING:
                word = words[i]
                value, i = expression(kinds, words, places, i + 2, stop, known)
                if value is not None:
                    target = word[1:-1] if quoted else word
                    known[target] = value
                    yield target, value
            else:
                i += 1
    for m in ELEMENT.finditer(text):
        yield m[1], Value(m[2], m.start(2), m.end(2))


GIVING = frozenset(("=", ":", ":=", "=>"))
#: <name>value</name> on one line.
ELEMENT = re.compile(r"<([A-Za-z_][\w.-]*)>([^<>\n]+)</\1>", re.A)
#: A line goes on if it ends with one of these, or if the next one starts with a plus.
OPEN_END = ("=", "+", "(", "\\", ":")


def statements(text: str):
    """Ranges of lines that can hold an assignment. A line that ends open, or is followed by a plus, takes the next one along."""
    at, n = 0, len(text)
    while at < n:
        m = GIVES.search(text, at)
        if not m:
            return
        start = text.rfind("\n", at, m.start()) + 1 or at
        line = m.start()
        while True:
            end = text.find("\n", line)
            end = n if end < 0 else end
            last = end
            while last > line and text[last - 1] in " \t\r":
                last -= 1
            follow = FOLLOWS.match(text, end + 1) if end < n else None
            if follow is None or not (last > line and (text[last - 1] in OPEN_END or follow[1] and (follow[1] == "+" or text[last - 1] in QUOTES))):
                break
            line = end + 1
        yield start, end
        at = end + 1


#: The next line, which is not empty: blanks and, if it may carry on, a plus or a quote (which joins a quote at the end of the line before).
QUOTES = "\"'`"
FOLLOWS = re.compile(r"[ \t]*(?:([+\"'`])|(?=[^\s]))")


def expression(kinds: list, words: list, places: list, i: int, stop: int, known: dict) -> tuple[Value | None, int]:
    """A literal, a known name, or a sum of them, from token ``i``; and the token after it."""
    value, plus = None, True
    while i < stop:
        kind, word = kinds[i], words[i]
        if kind == "line" or kind == "mark" and word == "(" and value is None:
            i += 1
            continue
        if word == "+" and value is not None and not plus:
            plus, i = True, i + 1
            continue
        if not plus and not (kind == "string" and kinds[i - 1] in ("string", "line")):
            break
        after = words[i + 1] if i + 1 < stop else ""
        if kind == "string":
            if after in GIVING and value is not None:
                break
            part = Value(word[1:-1], places[i] + 1, places[i] + len(word) - 1)
        elif kind == "bare":
            part = Value(word, places[i], places[i] + len(word))
        elif kind == "name" and after in GIVING and kinds[i - 1] == "line":
            break
        elif kind == "name" and word in known:
            part = known[word]
        elif kind == "name" and value is None and after not in GIVING and after != "(":
            part = Value(word, places[i], places[i] + len(word))
        else:
            break
        value = part if value is None else Value(left=value, right=part)
        plus, i = False, i + 1
    return value, i


def lexed_spans(text: str, least: float = 6.0) -> list[tuple[str, int, int]]:
    spans, by_names = set(), {}
    for name, value in pairs(text):
        by_name = by_names.get(name)
        if by_name is None:
            by_name = by_names[name] = name_score(name)
        if by_name >= 2 and not value.marked:
            by_shape = value.measured().score()
            if by_shape > 0 and by_name + by_shape >= least:
                spans.update(("literal", s, e) for s, e in value.literals(again=False) if e > s)
    return sorted(spans, key=lambda x: x[1:])


def scan_text(text: str | None) -> list[tuple[str, int, int]]:
    """All spans by start, then kind as listed, then end."""
    if not text:
        return []
    return sorted(base_spans(text) + lexed_spans(text), key=lambda s: (s[1], KINDS.index(s[0]), s[2]))


SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))


def scan_secrets(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, spans array<struct<kind, start, end>>) for every row."""
    rows = docs.select(docs[key].alias("key"), docs[text].cast("string").alias("text"))
    kind = docs.schema[key].dataType.simpleString()

    def scan(batches):
        for batch in batches:
            for part, texts in pieces(batch, 1):  # some rows at a time, by their size
                found = [[{"kind": k, "start": s, "end": e} for k, s, e in scan_text(t)] for t in texts]
                yield pa.RecordBatch.from_arrays([part.column("key"), pa.array(found, SPANS)], ["key", "spans"])

    out = rows.mapInArrow(scan, f"key {kind}, spans array<struct<kind:string,start:bigint,end:bigint>>")
    return out.withColumnRenamed("key", key)
