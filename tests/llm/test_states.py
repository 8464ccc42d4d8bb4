"""The states that tagging reads against those that training reads, and paths against all paths."""

from itertools import product

import numpy as np

from itemsmith.llm import pii


def test_states_are_those_of_training():
    rng = np.random.default_rng(2)
    net, x = pii.new_tagger(8, rng), rng.integers(0, pii.VOCABULARY, (40, 6)).astype(np.uint8)
    got = [h.copy() for h in pii.states(x, net.gates[0] * 3, net.recur[0])]
    assert np.abs(np.array(got) - np.array(list(pii.lstm(x, net.gates[0] * 3, net.recur[0])))).max() < 1e-5
    assert np.isfinite([h.copy() for h in pii.states(x, net.gates[0] * 1000, net.recur[0])]).all()  # exponentials that overflow


def test_paths_against_all_paths():
    rng = np.random.default_rng(5)
    scores, trans = rng.integers(-2, 3, (4, pii.LABELS, 12)).astype(np.float32), rng.integers(-2, 3, (pii.LABELS, pii.LABELS)).astype(np.float32)
    found = pii.viterbi(scores, trans)
    for column in range(12):
        value = lambda path: sum(scores[t, p, column] for t, p in enumerate(path)) + sum(trans[p, q] for p, q in zip(path, path[1:]))  # noqa: B023, E731
        assert value(found[:, column]) == max(value(p) for p in product(range(pii.LABELS), repeat=4))
