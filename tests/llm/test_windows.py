import numpy as np
import pytest

from itemsmith.llm import pii


def one_path(scores, trans):
    """Labels of the best path over all steps of (steps, labels)."""
    best, back = scores[0].astype(np.float64), []
    for e in scores[1:]:
        ways = best[:, None] + trans
        back.append(ways.argmax(0))
        best = ways.max(0) + e
    labels = [int(best.argmax())]
    for b in reversed(back):
        labels.append(int(b[labels[-1]]))
    return labels[::-1], float(best.max())


def merged(text, net):
    """Emissions of a whole text: each window's, averaged around the seams by hand."""
    starts, out, width = range(0, len(text), pii.STRIDE), np.zeros((len(text), pii.LABELS)), np.zeros(len(text))
    padded = np.concatenate([np.full(pii.CONTEXT, pii.BREAK), text, np.full(pii.STRIDE + 2 * pii.CONTEXT, pii.BREAK)]).astype(np.uint8)
    for n, s in enumerate(starts):
        e = pii.emissions(padded[s : s + pii.STRIDE + 2 * pii.CONTEXT][:, None], net)[:, :, 0]
        for j in range(pii.STRIDE + 2 * pii.CONTEXT):
            p = s - pii.CONTEXT + j
            if not 0 <= p < len(text):
                continue
            weight = 1.0
            if j < 2 * pii.CONTEXT and n > 0:
                weight = (j + 0.5) / (2 * pii.CONTEXT)
            elif j >= pii.STRIDE and s + pii.STRIDE < len(text):
                weight = 1 - (j - pii.STRIDE + 0.5) / (2 * pii.CONTEXT)
            elif not pii.CONTEXT <= j < pii.CONTEXT + pii.STRIDE:
                weight = 0.0
            out[p], width[p] = out[p] + weight * e[j], width[p] + weight
    assert np.allclose(width, 1)
    return out


def test_joined_scores_are_the_average_by_hand():
    rng = np.random.default_rng(1)
    net = pii.new_tagger(4, rng)
    texts = [pii.labelled_text(rng, n)[0] for n in (1, 5, 191, 192, 193, 230, 700, 1500)]
    part = [(k, s) for k, t in enumerate(texts) for s in range(0, len(t), pii.STRIDE)]
    scores = pii.joined_emissions(texts, part, net)
    for row, (k, s) in enumerate(part):
        want = merged(texts[k], net)[max(0, s - pii.CONTEXT) : s + pii.STRIDE + pii.CONTEXT]
        assert np.allclose(scores[max(0, pii.CONTEXT - s) :, :, row][: len(want)], want, atol=1e-4)


@pytest.mark.parametrize("chunk", [2, 3, 5])
def test_chunks_change_nothing(monkeypatch, chunk):
    rng = np.random.default_rng(2)
    texts = [pii.labelled_text(rng, n)[0] for n in (5, 192, 193, 700, 1500, 0, 3000)]
    whole = pii.tag_all(texts, pii.train())
    monkeypatch.setattr(pii, "CHUNK", chunk)
    made = pii.tag_all(texts, pii.train())
    same = np.concatenate([a == b for a, b in zip(whole, made)])
    assert same.mean() > 0.995  # the window between two chunks is decoded twice, each time with one of its seams


def test_windows_are_near_the_best_path_over_the_whole_text():
    net = pii.train()
    text = pii.labelled_text(np.random.default_rng(3), 6000)[0]
    labels, _ = one_path(merged(text, net), net.trans)
    assert (pii.tag_all([text], net)[0] == np.array(labels)).mean() > 0.995
