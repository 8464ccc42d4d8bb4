"""Toxicity by compression distance between a toxic and an ordinary zstandard dictionary.

Both dictionaries are trained on labelled text. Nearly all of a toxic text is
ordinary text, so the toxic dictionary's samples are the toxic documents without
what occurs in ordinary ones or does not recur; then the ordinary dictionary's
content is appended to it, so that ordinary text costs the same under both and a
window of a few words is shorter under the toxic dictionary only for what is toxic
in it. A fixed anchor that both dictionaries end with starts each window, so that a
window is never stored raw.

A window's distance is its length under the ordinary dictionary less that under the
toxic one. Two thresholds decide: one on windows, beyond which distances are summed,
and one on that sum over a power of the number of windows. Both, and the power, are
calibrated on distances of labelled documents that the dictionaries have not seen,
weighted as often as the classes occur. The score is s / (s + threshold).

Fitting uses a bounded sample of labelled rows: ``per_class`` documents of each
class, by hash, of at most LONGEST characters. Scoring reads every whole text in an
Arrow map: no shuffle.

Edge cases: null and empty texts have no windows and score 0; if a class has fewer
than 4 labelled documents every score is 0; repeated rows and rows that share a key
get a score each, equal texts equal ones; a label without a key, or null, teaches
nothing, and a key labelled both ways counts as toxic; other columns, whatever their
names, are not read; an empty table gives an empty result.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pieces

#: Labelled documents of each class that a model may be fitted on; a documented bound.
PER_CLASS = 1600
#: Characters of the longest document that a model may be fitted on; longer ones are scored like any other.
LONGEST = 50_000
WORDS = 4
LEVEL = 12
TOXIC_BYTES, ORDINARY_BYTES = 2048, 2048
SEGMENT, DMER = 16, 6
#: A toxic word is spread over LEAST toxic documents and over this share of them; RARER times fewer ordinary ones have it.
LEAST, RECURS, RARER = 4, 0.02, 20
#: Thresholds of windows and powers of their number that calibration chooses from.
STEPS, POWERS = (1, 2, 3, 4, 5, 6, 7, 8), (0.0, 0.25, 0.5, 0.75)
FOLDS = 4
ANCHOR = bytes([*range(1, 9), *range(14, 32)]) + b" "


def tokens(text: str | None) -> list[bytes]:
    return text.lower().encode().split() if text else []


def windows(words: list[bytes]) -> list[bytes]:
    return [ANCHOR + b" ".join(words[i : i + WORDS]) + b" " for i in range(0, len(words), WORDS)]


def trained(samples: list[bytes], size: int) -> bytes:
    """Dictionary content; the samples themselves if there is too little to train on."""
    try:
        return zstandard.train_dictionary(size, samples, k=SEGMENT, d=DMER).as_bytes()
    except zstandard.ZstdError:
        return b" ".join(samples)[-size:]


@dataclass
class Model:
    toxic: bytes
    ordinary: bytes
    step: int = 1
    power: float = 0.0
    threshold: float = 1.0

    def measures(self) -> tuple:
        def sized(content: bytes):
            held = zstandard.ZstdCompressionDict(content + ANCHOR, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            held.precompute_compress(level=LEVEL)
            return zstandard.ZstdCompressor(level=LEVEL, dict_data=held, write_content_size=False, write_checksum=False, write_dict_id=False).compress

        return sized(self.ordinary), sized(self.toxic + self.ordinary)


def distances(text: str | None, measures: tuple) -> np.ndarray:
    """The compression distance of each window."""
    ordinary, toxic = measures
    return np.array([len(ordinary(w)) - len(toxic(w)) for w in windows(tokens(text))], np.float64)


def excess(d: np.ndarray, step: int, power: float) -> float:
    """What the distances have beyond the window threshold, over a power of their number."""
    return float(np.maximum(d - step + 1, 0).sum() / len(d) ** power) if len(d) else 0.0


def spread(texts: list[list[bytes]]) -> Counter:
    """For each word the lesser of its documents and of the different words that it follows. Copies of a passage, or a list in one document, add little to it."""
    after = Counter(w for _, w in {pair for words in texts for pair in zip([b"", *words], words, strict=False)})
    documents = Counter(w for words in texts for w in set(words))
    return Counter({w: min(n, documents[w]) for w, n in after.items()})


def dictionaries(bad: list[list[bytes]], good: list[list[bytes]]) -> Model:
    common, ordinary = spread(bad), Counter(w for words in good for w in set(words))
    least = max(LEAST, round(RECURS * len(bad)))
    telling = {w for w, n in common.items() if n >= least and ordinary[w] * RARER * len(bad) <= n * len(good)}
    pure = [b" " + b" ".join(w for w in words if w in telling) + b" " for words in bad]
    return Model(trained([p for p in pure if len(p) > 8] or [b" "], TOXIC_BYTES), trained([b" ".join(w) for w in good], ORDINARY_BYTES))


def fit(texts: list[str], toxic: list[int], prior: float) -> Model | None:
    """Dictionaries from all documents; the calibration from the distances of each fold under dictionaries of the others."""
    bad, good = ([t for t, y in zip(texts, toxic, strict=True) if bool(y) == k] for k in (True, False))
    if min(len(bad), len(good)) < 4:
        return None
    words_bad, words_good = ([tokens(t) for t in x] for x in (bad, good))
    held, y = [], []
    for fold in range(FOLDS):
        rest = lambda held, fold=fold: [w for i, w in enumerate(held) if i % FOLDS != fold]
        measures = dictionaries(rest(words_bad), rest(words_good)).measures()
        for label, own in ((1, bad[fold::FOLDS]), (0, good[fold::FOLDS])):
            held += [distances(t, measures) for t in own]
            y += [label] * len(own)
    model = dictionaries(words_bad, words_good)
    model.step, model.power, model.threshold = calibrate(held, np.array(y), prior)
    return model


def calibrate(held: list[np.ndarray], y: np.ndarray, prior: float) -> tuple[int, float, float]:
    """(window threshold, power, document threshold) with the most documents on their side, weighted as if the classes were sampled as often as they occur."""
    weigh = np.where(y == 1, prior / y.mean(), -(1 - prior) / (1 - y.mean()))
    found = []
    for step in STEPS:
        for power in POWERS:
            s = np.array([excess(d, step, power) for d in held])
            order = np.argsort(-s, kind="stable")
            falling, gain = s[order], np.cumsum(weigh[order])
            ends = np.flatnonzero((falling > np.append(falling[1:], 0)) & (falling > 0))  # documents down to here are called toxic
            if len(ends):
                at = ends[gain[ends].argmax()]
                found.append((gain[at], -step, -power, (falling[at] + np.append(falling, 0)[at + 1]) / 2))
    best = max(found, default=(0, -1, 0.0, 1.0))
    return -best[1], -best[2], float(best[3])


def fit_on(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "toxic", per_class: int = PER_CLASS, longest: int = LONGEST) -> Model | None:
    """Fits on at most ``per_class`` documents of each class with at most ``longest`` characters, chosen by a hash of the key."""
    known = labels.select(labels[key].alias("k"), (labels[label] == 1).cast("int").alias("y")).where("k is not null and y is not null").groupBy("k").agg(F.max("y").alias("y"))
    counts = dict(known.groupBy("y").count().collect())
    if len(counts) < 2:
        return None
    chosen = [r for y in (0, 1) for r in known.where(F.col("y") == y).orderBy(F.xxhash64("k"), "k").limit(per_class).collect()]
    ids = docs.sparkSession.createDataFrame(chosen, known.schema)
    body = docs[text].cast("string")
    rows = docs.select(docs[key].alias("k"), body.alias("t")).where(F.length(body) <= longest).join(F.broadcast(ids), "k")
    rows = rows.groupBy("k", "y").agg(F.min("t").alias("t")).orderBy(F.xxhash64("k"), "k").collect()  # one text of a key, however often it occurs
    return fit([r["t"] for r in rows], [r["y"] for r in rows], counts[1] / (counts[0] + counts[1]))


def scores(texts: list[str | None], model: Model, measures: tuple) -> np.ndarray:
    s = np.array([excess(distances(t, measures), model.step, model.power) for t in texts], np.float64)
    return s / (s + model.threshold)


def score_documents(docs: DataFrame, model: Model | None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, score) for every row; from 0.5 on a document counts as toxic."""
    rows = docs.select(docs[key].alias("key"), docs[text].cast("string").alias("text"))

    def run(batches):
        measures = model.measures() if model else None
        for batch in batches:
            for part, texts in pieces(batch, 1):
                made = scores(texts, model, measures) if model else np.zeros(len(texts))
                yield pa.RecordBatch.from_arrays([part.column("key"), pa.array(made)], ["key", "score"])

    return rows.mapInArrow(run, f"key {docs.schema[key].dataType.simpleString()}, score double").withColumnRenamed("key", key)


def keep_ordinary(docs: DataFrame, model: Model | None, text: str = "text", threshold: float = 0.5) -> DataFrame:
    """The rows whose score is below the threshold, unchanged; without a model all rows."""
    if model is None:
        return docs
    place = docs.columns.index(text)

    def run(batches):
        measures = model.measures()
        for batch in batches:
            for part, texts in pieces(batch, place):
                yield part.filter(pa.array(scores(texts, model, measures) < threshold))

    return docs.mapInArrow(run, docs.schema)
