"""Personal data: fixed patterns plus a character BiLSTM with CRF transitions, trained in numpy.

The network reads character classes through one LSTM in each direction; a linear
layer scores the kinds and a CRF layer scores their transitions. It is trained on
labelled spans of generated text (plain, spaced and disguised forms of each kind
among prose and numbers that are none), so that fitting does not depend on the
table. Whole texts are cut into overlapping windows, whose scores are averaged where
they overlap, so that both windows of a seam read the same. Each window is decoded
by Viterbi with its context on both sides and gives its middle; spans that meet at a
seam are joined, and what touches a fixed-pattern span is left to that. Runs as an
Arrow map over bounded chunks of windows: no shuffle, no growth. (One path over each
whole text gives the same labels but for fewer than 5 of 1000 characters, and was too slow
on long texts, whose open stretches it steps through one character after the other.)

Edge cases: null and empty texts have no spans; very long texts are many windows;
ties between paths go to the smaller label; rows without a key, repeated rows and
rows that share a key give a result each; other columns, whatever their names, are
not read (``redact`` leaves them as they are); an empty table gives an empty result.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import pieces

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, *(f"near_{k}" for k in BASE))
LABELS = len(BASE) + 1  # 0 is outside

DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
#: Starting inside a run of digits can only fail, so the run's first digit alone is tried.
IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        n = int(c) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[str, int, int]]:
    spans, end, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            spans.append(("email", start, m.end()))
            end = m.end()
        at = text.find("@", max(at + 1, end))
    for m in IP.finditer(text):
        if all(len(p := x.lstrip("0")) <= 3 and int(p or 0) <= 255 for x in m.group().split(".")):
            spans.append(("ip", m.start(), m.end()))
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 12 and 12 <= len(d := m.group().replace(" ", "").replace("-", "")) <= 19 and luhn(d):
            spans.append(("card", m.start(), m.end()))
    for m in PHONE.finditer(text):
        if 9 <= sum(c.isdigit() for c in m.group()) <= 15:
            spans.append(("phone", m.start(), m.end()))
    return spans


# Characters as classes: printable ASCII with folded case and digits, then letters, space and the rest.
OTHER, LETTER, BLANK, BREAK = 0, 1, 2, 3
_SINGLE = "abcdefghijklmnopqrstuvwxyz0@.-+()[]{}:,;/_'\"#&*%=<>!?|"
VOCABULARY = 4 + len(_SINGLE)


@lru_cache(1)
def classes() -> np.ndarray:
    """Class of each code point up to 65535; higher ones are OTHER."""
    table = np.array([LETTER if chr(i).isalpha() else BLANK if chr(i).isspace() else OTHER for i in range(1 << 16)], np.uint8)
    for i, c in enumerate(_SINGLE):
        table[ord(c)] = table[ord(c.upper())] = 4 + i
    table[ord("0") : ord("9") + 1] = 4 + _SINGLE.index("0")
    table[ord("\n")] = BREAK
    return table


def encoded(text: str) -> np.ndarray:
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return np.where(points < 1 << 16, classes()[np.minimum(points, (1 << 16) - 1)], OTHER).astype(np.uint8)


# Generated labelled text.

_PARTS = "th er on an re he in ed nd ha at en es of or nt ea ti to it st io le is ou ar as de rt ve que tion ment sch keit ción para lich aux".split()


def _word(rng) -> str:
    return "".join(rng.choice(_PARTS) for _ in range(rng.integers(1, 4)))


def _digits(rng, n: int) -> str:
    return "".join(map(str, rng.integers(0, 10, n)))


def _email(rng) -> str:
    name = _word(rng) + rng.choice(["", ".", "_", "-"]) + (_word(rng) if rng.random() < 0.5 else _digits(rng, 2))
    host, top = _word(rng) + rng.choice(["", _digits(rng, 1), "." + _word(rng)]), rng.choice(["com", "org", "net", "de", "fr", "io"])
    at, dot = [("@", "."), (" at ", " dot "), ("[at]", "[dot]"), (" [at] ", " [dot] "), ("(at)", "(dot)"), (" (at) ", "."), (" @ ", "."), ("@", " . ")][rng.choice(8, p=[0.44, *[0.08] * 7])]
    return name + at + host.replace(".", dot) + dot + top


def _ip(rng) -> str:
    dot = rng.choice([".", "[.]", " . ", "(.)", " dot "], p=[0.6, 0.2, 0.1, 0.05, 0.05])
    return dot.join(str(x) for x in rng.integers(0, 256, 4))


def _card(rng) -> str:
    gap = rng.choice(["", " ", "-", ".", "  ", "/", "_"], p=[0.4, 0.2, 0.1, 0.1, 0.1, 0.05, 0.05])
    groups = [4, 4, 4, 4] if rng.random() < 0.8 else [4, 6, 5]
    return gap.join(_digits(rng, n) for n in groups)


def _phone(rng) -> str:
    a, b, c = _digits(rng, 3), _digits(rng, 3), _digits(rng, 4)
    country = rng.choice(["+1 ", "+" + _digits(rng, 2) + " ", "", "00" + _digits(rng, 2) + " ", "+1-", "1-"])
    return country + rng.choice([f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a} {b} {c}", f"({a}) {b} {c}", f"{a}.{b}.{c}", f"{a}/{b}-{c}"], p=[0.4, 0.2, 0.1, 0.1, 0.1, 0.1])


def _harmless(rng) -> str:
    pick = rng.integers(0, 9)
    if pick == 0:
        return f"{rng.integers(1900, 2030)}-{rng.integers(1, 13):02d}-{rng.integers(1, 29):02d}"
    if pick == 1:
        return f"{rng.integers(0, 24)}:{rng.integers(0, 60):02d}"
    if pick == 2:
        return rng.choice(["$", "", "v", "Version "]) + f"{rng.integers(0, 1000)}.{rng.integers(0, 100)}" + rng.choice(["", ".0", "%"])
    if pick == 3:
        return "".join(rng.choice(list("0123456789abcdef"), rng.integers(8, 41)))
    if pick == 4:
        return rng.choice(["token = \"", "password="]) + "".join(rng.choice(list("0123456789abcdef"), 18)) + "\" "
    if pick == 5:
        return "AKIA" + "".join(rng.choice(list("ABCDEFGHJKLMNPQRSTUVWXYZ234567"), 16))
    if pick == 6:
        return "http://" + _word(rng) + ".example.com/" + _word(rng) + "/" + _digits(rng, rng.integers(1, 5))
    if pick == 7:
        return _digits(rng, rng.integers(1, 8))
    return rng.choice(["CC BY-NC 4.0", "at", "dot", "(" + _word(rng) + ")", _word(rng) + rng.choice(["***", "&&&", "$$$", "###", "%%%", "!!"]), "| " + _word(rng) + " |"])


def labelled_text(rng, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(classes, labels) of generated text."""
    text, labels = "", []
    makers = (_email, _ip, _card, _phone)
    while len(text) < length:
        r = rng.random()
        kind = int(rng.integers(1, LABELS)) if r < 0.12 else 0
        piece = makers[kind - 1](rng) if kind else _harmless(rng) if r < 0.24 else _word(rng)
        piece = piece.capitalize() if not kind and rng.random() < 0.1 else piece
        gap = rng.choice([" ", ", ", ". ", "\n", ""], p=[0.83, 0.06, 0.06, 0.03, 0.02])
        text, labels = text + piece + gap, labels + [kind] * len(piece) + [0] * len(gap)
    return encoded(text[:length]), np.array(labels[:length], np.uint8)


# The network. Arrays are (units, batch), so that each gate is one contiguous block.


@dataclass
class Tagger:
    gates: list[np.ndarray]  # for each direction, (vocabulary, 4 h): class embedding times input weights, with the bias
    recur: list[np.ndarray]  # for each direction, (4 h, h)
    emit: np.ndarray  # (labels, 2 h)
    bias: np.ndarray  # (labels,)
    trans: np.ndarray  # (labels, labels), from and to

    def params(self) -> list[np.ndarray]:
        return [*self.gates, *self.recur, self.emit, self.bias, self.trans]


def new_tagger(hidden: int, rng) -> Tagger:
    f = lambda *s: (rng.normal(0, 0.3, s)).astype(np.float32)
    gates = [f(VOCABULARY, 4 * hidden) for _ in range(2)]
    for g in gates:
        g[:, hidden : 2 * hidden] += 1  # remember at first
    return Tagger(gates, [f(4 * hidden, hidden) for _ in range(2)], f(LABELS, 2 * hidden), np.zeros(LABELS, np.float32), np.zeros((LABELS, LABELS), np.float32))


def lstm(x: np.ndarray, gates: np.ndarray, recur: np.ndarray, keep: list | None = None):
    """Yields the hidden state (h, batch) at each step of x (steps, batch). Sigmoids are (1 + tanh(z / 2)) / 2."""
    hidden = recur.shape[1]
    halve = np.repeat(np.float32([0.5, 0.5, 0.5, 1]), hidden)[:, None]
    table, weights = np.ascontiguousarray((gates * halve.T).T), np.ascontiguousarray(recur * halve)
    h, c = np.zeros((hidden, x.shape[1]), np.float32), np.zeros((hidden, x.shape[1]), np.float32)
    for row in x:
        z = table.take(row, axis=1)
        z += weights @ h
        np.tanh(z, out=z)
        s = z[: 3 * hidden]
        s += 1
        s *= 0.5
        before, last = c, h
        c = z[hidden : 2 * hidden] * before + z[:hidden] * z[3 * hidden :]
        t = np.tanh(c)
        h = z[2 * hidden : 3 * hidden] * t
        if keep is not None:
            keep.append((row, z, before, t, last))
        yield h


def states(x: np.ndarray, gates: np.ndarray, recur: np.ndarray):
    """The hidden states of ``lstm``, without its memory: every step is made in the same few arrays, so a state is to be read before the next.

    Sigmoids are 1 / (1 + exp(-z)) and tanh(z) is 2 / (1 + exp(-2 z)) - 1, since numpy's exponential takes a fraction of the time of its tanh.
    """
    hidden, batch = recur.shape[1], x.shape[1]
    scale = np.repeat(np.float32([-1, -1, -1, -2]), hidden)[:, None]
    table, weights = np.ascontiguousarray((gates * scale.T).T), np.ascontiguousarray(recur * scale)
    z, more = np.empty((2, 4 * hidden, batch), np.float32)
    h, c, t = np.zeros((3, hidden, batch), np.float32)
    take, forget, give, new = z[:hidden], z[hidden : 2 * hidden], z[2 * hidden : 3 * hidden], z[3 * hidden :]
    for row in x.astype(np.intp):
        table.take(row, axis=1, out=z, mode="clip")
        np.matmul(weights, h, out=more)
        z += more
        with np.errstate(over="ignore"):  # an infinite exponential is a sigmoid of 0
            np.exp(z, out=z)
        z += 1
        np.reciprocal(z, out=z)
        new *= 2
        new -= 1
        c *= forget
        take *= new
        c += take
        np.multiply(c, -2, out=t)
        with np.errstate(over="ignore"):
            np.exp(t, out=t)
        t += 1
        np.divide(2, t, out=t)
        t -= 1
        np.multiply(give, t, out=h)
        yield h


def emissions(x: np.ndarray, net: Tagger) -> np.ndarray:
    """(steps, labels, batch)."""
    hidden, out = net.recur[0].shape[1], np.empty((len(x), LABELS, x.shape[1]), np.float32)
    ahead, back = net.emit[:, :hidden], net.emit[:, hidden:]
    for t, h in enumerate(states(x, net.gates[0], net.recur[0])):
        np.matmul(ahead, h, out=out[t])
    for t, h in enumerate(states(x[::-1], net.gates[1], net.recur[1])):
        out[-1 - t] += back @ h
    out += net.bias[:, None]
    return out


def viterbi(scores: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """Labels (steps, batch) of the best path of each column.

    A column where no label can beat ``outside`` anywhere, even at the best transitions, is outside throughout; the rest are decoded.
    """
    steps, _, batch = scores.shape
    out = np.zeros((steps, batch), np.uint8)
    gain = 2 * max(0.0, float((trans - trans[0, 0]).max()))
    live = np.flatnonzero((scores[:, 1:].max(1) - scores[:, 0] + gain).max(0) >= 0)
    if not len(live):
        return out
    part = scores[:, :, live]
    best, back = part[0], np.zeros((steps, LABELS, len(live)), np.uint8)
    for t in range(1, steps):
        top = best[0] + trans[0][:, None]
        for label in range(1, LABELS):  # ties stay with the smaller label
            way = best[label] + trans[label][:, None]
            np.copyto(back[t], label, where=way > top)
            np.maximum(top, way, out=top)
        best = top + part[t]
    at, columns = best.argmax(0), np.arange(len(live))
    for t in range(steps - 1, -1, -1):
        out[t, live] = at
        at = back[t, at, columns] if t else at
    return out


def _lse(a: np.ndarray, axis: int) -> np.ndarray:
    top = a.max(axis, keepdims=True)
    return (top + np.log(np.exp(a - top).sum(axis, keepdims=True))).squeeze(axis)


def gradients(x: np.ndarray, y: np.ndarray, net: Tagger) -> tuple[float, list[np.ndarray]]:
    """Loss and gradients of the CRF's negative log likelihood, by back-propagation through both directions."""
    hidden, (steps, batch) = net.recur[0].shape[1], x.shape
    keeps: list[list] = [[], []]
    hs = [np.array(list(lstm(x, net.gates[0], net.recur[0], keeps[0]))), np.array(list(lstm(x[::-1], net.gates[1], net.recur[1], keeps[1])))]
    both = np.concatenate([hs[0], hs[1][::-1]], axis=1)
    e = np.einsum("lh,thb->tlb", net.emit, both) + net.bias[:, None]
    alpha, beta = np.empty_like(e), np.zeros_like(e)
    alpha[0] = e[0]
    for t in range(1, steps):
        alpha[t] = e[t] + _lse(alpha[t - 1][:, None] + net.trans[:, :, None], 0)
    for t in range(steps - 2, -1, -1):
        beta[t] = _lse(net.trans[:, :, None] + (e[t + 1] + beta[t + 1])[None], 1)
    total = _lse(alpha[-1], 0)
    gold = np.take_along_axis(e, y[:, None], 1).sum((0, 1)) + net.trans[y[:-1], y[1:]].sum(0)
    de = np.exp(alpha + beta - total)
    np.put_along_axis(de, y[:, None], np.take_along_axis(de, y[:, None], 1) - 1, 1)
    pair = np.exp(alpha[:-1, :, None] + net.trans[None, :, :, None] + (e[1:] + beta[1:])[:, None] - total).sum((0, 3))
    np.add.at(pair, (y[:-1].ravel(), y[1:].ravel()), -1)
    de /= batch
    d_emit, d_bias = np.einsum("tlb,thb->lh", de, both), de.sum((0, 2))
    dh_all = np.einsum("lh,tlb->thb", net.emit, de)
    grads = []
    for way in range(2):
        dh_out = dh_all[:, :hidden] if way == 0 else dh_all[::-1, hidden:]
        d_gates, d_recur = np.zeros_like(net.gates[way]), np.zeros_like(net.recur[way])
        dh, dc = np.zeros((hidden, batch), np.float32), np.zeros((hidden, batch), np.float32)
        for t in range(steps - 1, -1, -1):
            row, z, before, tanh_c, last = keeps[way][t]
            i, f, o, g = z[:hidden], z[hidden : 2 * hidden], z[2 * hidden : 3 * hidden], z[3 * hidden :]
            dh = dh + dh_out[t]
            dc = dc + dh * o * (1 - tanh_c**2)
            dz = np.concatenate([dc * g * i * (1 - i), dc * before * f * (1 - f), dh * tanh_c * o * (1 - o), dc * i * (1 - g**2)])
            np.add.at(d_gates, row, dz.T)
            d_recur += dz @ last.T
            dh, dc = net.recur[way].T @ dz, dc * f
        grads.append((d_gates, d_recur))
    return float((total - gold).mean()), [grads[0][0], grads[1][0], grads[0][1], grads[1][1], d_emit, d_bias, (pair / batch).astype(np.float32)]


@lru_cache(4)
def train(hidden: int = 8, rounds: int = 260, batch: int = 96, steps: int = 96, seed: int = 11, rate: float = 0.02) -> Tagger:
    """A tagger fitted by Adam on generated text; the same for the same arguments."""
    rng = np.random.default_rng(seed)
    net = new_tagger(hidden, rng)
    params = net.params()
    first, second = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    text, labels = labelled_text(rng, batch * steps * 24)
    for n in range(1, rounds + 1):
        starts = rng.integers(0, len(text) - steps, batch)
        at = starts[None, :] + np.arange(steps)[:, None]
        _, grads = gradients(text[at], labels[at].astype(np.int64), net)
        step = rate * min(1, n / 20) * (0.1 + 0.9 * (1 - n / rounds))
        for p, g, m, v in zip(params, grads, first, second, strict=True):
            g = np.clip(g, -1, 1)
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            p -= (step * (m / (1 - 0.9**n)) / (np.sqrt(v / (1 - 0.99**n)) + 1e-8)).astype(np.float32)
    return net


STRIDE, CONTEXT, CHUNK = 192, 32, 1024


def tag_all(texts: list[np.ndarray], net: Tagger) -> list[np.ndarray]:
    """Labels of each character. Overlapping windows first agree on the scores of what they share; each is decoded with its context and gives its own STRIDE characters."""
    windows = [(k, s) for k, t in enumerate(texts) for s in range(0, len(t), STRIDE)]
    out, at, goes_on = [np.zeros(len(t), np.uint8) for t in texts], 0, False
    while at < len(windows):
        part = windows[at : at + CHUNK]
        labels = viterbi(joined_emissions(texts, part, net), net.trans)[CONTEXT : CONTEXT + STRIDE]
        if goes_on:
            labels[: STRIDE - CONTEXT, 0] = 0
        # A chunk that ends inside a text reads its last window again with the next chunk, for the seam on its other side.
        resumed, goes_on = goes_on, len(part) > 1 and at + len(part) < len(windows) and windows[at + len(part)][0] == part[-1][0]
        if goes_on:
            labels[STRIDE - CONTEXT :, -1] = 0
        for row in np.flatnonzero(labels.any(0)):
            k, s = part[row]
            own = labels[:, row][: len(texts[k]) - s]
            out[k][s : s + len(own)] = np.where(own > 0, own, out[k][s : s + len(own)]) if row == 0 and resumed else own
        at += len(part) - goes_on
    return out


def joined_emissions(texts: list[np.ndarray], part: list[tuple[int, int]], net: Tagger) -> np.ndarray:
    """(steps, labels, windows): the scores of each window. Around a seam the two readings are averaged, each by its distance from its window's end, and both windows get the average."""
    x = np.full((len(part), STRIDE + 2 * CONTEXT), BREAK, np.uint8)
    for row, (k, s) in enumerate(part):
        piece = texts[k][max(0, s - CONTEXT) : s + STRIDE + CONTEXT]
        x[row, max(0, CONTEXT - s) :][: len(piece)] = piece
    scores = emissions(np.ascontiguousarray(x.T), net)
    share = ((np.arange(2 * CONTEXT, dtype=np.float32) + 0.5) / (2 * CONTEXT))[:, None, None]
    ends = np.flatnonzero([a[0] != b[0] for a, b in zip(part, part[1:])]) + 1
    for first, end in zip([0, *ends], [*ends, len(part)], strict=True):  # the windows of one text
        if end - first > 1:
            before, after = scores[STRIDE:, :, first : end - 1], scores[: 2 * CONTEXT, :, first + 1 : end]
            both = after - before
            both *= share
            both += before
            before[:], after[:] = both, both
    return scores


#: Characters that a span does not begin or end with, and the least digits of a kind.
EDGES = " \t\r\n,;:.!?\"'|"
LEAST_DIGITS = {"email": 0, "ip": 4, "card": 12, "phone": 7}


def near_spans(text: str, labels: np.ndarray, taken: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Spans of equal labels, trimmed, that are whole enough for their kind and touch no fixed-pattern span."""
    edges = np.flatnonzero(np.diff(np.concatenate([[0], labels, [0]])))
    spans = []
    for start, end in zip(edges[:-1], edges[1:], strict=True):
        if not labels[start]:
            continue
        start, end, kind = int(start), int(end), BASE[labels[start] - 1]
        while start < end and text[start] in EDGES:
            start += 1
        while end > start and text[end - 1] in EDGES:
            end -= 1
        body = text[start:end]
        if end - start < 7 or sum(c.isdigit() for c in body) < LEAST_DIGITS[kind] or kind == "email" and not re.search(r"@|\bat\b", body):
            continue
        if not any(s < end and start < e for _, s, e in taken):
            spans.append((f"near_{kind}", start, end))
    return spans


SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))


def find_spans(texts: list[str | None], net: Tagger) -> list[list[tuple[str, int, int]]]:
    texts = [t or "" for t in texts]
    found = []
    for text, labels in zip(texts, tag_all([encoded(t) for t in texts], net), strict=True):
        spans = base_spans(text)
        if labels.any():
            spans += near_spans(text, labels, spans)
        found.append(sorted(spans, key=lambda s: (s[1], KINDS.index(s[0]), s[2])))
    return found


def find_pii(docs: DataFrame, key: str = "doc_id", text: str = "text", net: Tagger | None = None) -> DataFrame:
    """(key, spans array<struct<kind, start, end>>) for every row; learned kinds are named near_..."""
    rows = docs.select(docs[key].alias("key"), docs[text].cast("string").alias("text"))
    net = net or train()

    def run(batches):
        for batch in batches:
            for part, texts in pieces(batch, 1):  # some rows at a time, by their size
                made = [[{"kind": k, "start": s, "end": e} for k, s, e in x] for x in find_spans(texts, net)]
                yield pa.RecordBatch.from_arrays([part.column("key"), pa.array(made, SPANS)], ["key", "spans"])

    out = rows.mapInArrow(run, f"key {docs.schema[key].dataType.simpleString()}, spans array<struct<kind:string,start:bigint,end:bigint>>")
    return out.withColumnRenamed("key", key)


def redact(docs: DataFrame, key: str = "doc_id", text: str = "text", net: Tagger | None = None) -> DataFrame:
    """The rows with each span of ``text`` replaced by its kind in brackets; overlapping spans become one."""
    net = net or train()
    place, kind = docs.columns.index(text), docs.schema

    def run(batches):
        for batch in batches:
            for part, texts in pieces(batch, place):
                made = [masked(t, s) for t, s in zip(texts, find_spans(texts, net), strict=True)]
                columns = [pa.array(made, part.column(i).type) if i == place else part.column(i) for i in range(part.num_columns)]
                yield pa.RecordBatch.from_arrays(columns, names=part.schema.names)

    return docs.mapInArrow(run, kind)


def masked(text: str | None, spans: list[tuple[str, int, int]]) -> str | None:
    if not text or not spans:
        return text
    out, at = [], 0
    for kind, start, end in spans:
        if start >= at:
            out += [text[at:start], f"[{kind.removeprefix('near_')}]"]
        at = max(at, end)
    return "".join([*out, text[at:]])
