import random

import numpy as np
import zstandard

from itemsmith.llm import toxicity

SYLLABLES = "ba lo mi ren tas ko fel gor un shi vor dal pem qui zan".split()


def texts(seed, n, bad):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choices(SYLLABLES, k=rng.randrange(1, 4)))
    out = []
    for _ in range(n):
        words = [word() for _ in range(rng.randrange(20, 200))]
        for _ in range(rng.randrange(1, 4) if bad else 0):
            words.insert(rng.randrange(len(words)), rng.choice(["grunk", "vilewort", "scumlike"]))
        out.append(" ".join(words))
    return out


def plain_length(window, content):
    """The compressed length with the dictionary loaded as raw content at each call."""
    held = zstandard.ZstdCompressionDict(content + toxicity.ANCHOR, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
    return len(zstandard.ZstdCompressor(level=toxicity.LEVEL, dict_data=held, write_content_size=False, write_checksum=False, write_dict_id=False).compress(window))


def test_scores_are_those_of_plain_compression():
    bad, good = texts(1, 90, True), texts(2, 200, False)
    model = toxicity.fit(bad + good, [1] * 90 + [0] * 200, 0.2)
    new = texts(3, 12, True) + texts(4, 12, False) + ["", None, "one"]
    made = toxicity.scores(new, model, model.measures())
    for text, score in zip(new, made):
        words = (text or "").lower().encode().split()
        d = []
        for i in range(0, len(words), toxicity.WORDS):
            window = toxicity.ANCHOR + b" ".join(words[i : i + toxicity.WORDS]) + b" "
            d.append(plain_length(window, model.ordinary) - plain_length(window, model.toxic + model.ordinary))
        s = sum(max(x - model.step + 1, 0) for x in d) / len(d) ** model.power if d else 0.0
        assert abs(score - s / (s + model.threshold)) < 1e-12
    assert (made[:12] >= 0.5).mean() > 0.8 and (made[12:] < 0.5).all()


def test_thresholds_are_the_best_on_the_folds():
    rng = np.random.default_rng(0)
    y = np.array([1] * 40 + [0] * 60)
    held = [rng.integers(-3, 4 + 3 * k, rng.integers(0, 30)).astype(float) for k in y]
    step, power, threshold = toxicity.calibrate(held, y, 0.1)

    def gain(step, power, threshold):
        s = np.array([toxicity.excess(d, step, power) for d in held])
        return 0.1 / 0.4 * (s >= threshold)[y == 1].sum() - 0.9 / 0.6 * (s >= threshold)[y == 0].sum()

    every = [gain(c, e, t) for c in toxicity.STEPS for e in toxicity.POWERS for t in {toxicity.excess(d, c, e) for d in held} if t > 0]
    assert abs(gain(step, power, threshold) - max(every)) < 1e-9
    assert toxicity.calibrate([np.zeros(3)] * 100, y, 0.1) == (1, 0.0, 1.0)


def test_hot_keys_and_long_texts_do_not_reach_the_driver(spark, monkeypatch):
    bad, good = texts(5, 20, True), texts(6, 30, False)
    rows = [(i, t) for i, t in enumerate(bad + good)] + [(3, bad[3])] * 500 + [(60, "long " * 20_000)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, 1 if i < 20 or i == 60 else 0) for i in range(61)] + [(None, 1), (4, 0), (5, None)], "doc_id bigint, toxic int")
    seen = []
    monkeypatch.setattr(toxicity, "fit", lambda t, y, prior: seen.append((t, y)))
    toxicity.fit_on(docs, labels)
    assert sorted(zip(*seen[0])) == sorted([(t, 1) for t in bad] + [(t, 0) for t in good])
