"""Each form of hidden word alone in a text."""

import itertools
import random

import numpy as np
import pytest

from probmine.llm import toxicity


def _restorer(words):
    costs = np.full((28, 28, 28), 2.0)
    for w in words:
        codes = [27, 27] + [ord(c) - 97 for c in w] + [27]
        for a, b, c in zip(codes, codes[1:], codes[2:]):
            costs[a, b, c] = 0.1
    return toxicity.Restorer(costs.tolist())


@pytest.mark.parametrize("hidden, word", [("l00ser", "looser"), ("a$$hole", "asshole"), ("b00bs", "boobs"), ("id10t", "idiot"), ("as5,", "ass,"), ("i_d_i_o_t", "idiot"), ("tr4sh", "trash"), ("trasssh", "trash"), ("i d i o t", "idiot")])
def test_each_form_is_restored_alone(hidden, word):
    restore = _restorer(["looser", "asshole", "boobs", "idiot", "ass", "trash"])
    assert restore(f"you are {hidden}") == f"you are {word}"


def test_a_final_mark_keeps_the_plain_word():
    assert "=idiot" in toxicity.features_of(_restorer(["idioti"])("you idiot!"))


def _choices(span):
    """Every reading of a span with its channel cost, as the lattice allows."""
    separated = len(span) > 4 and all(c in toxicity._SEPARATORS for c in span[1::2])
    runs = [(c, 1) for c in span[::2]] if separated else [(c, len(list(g))) for c, g in itertools.groupby(span)]
    for c, run in runs:
        if c.isalpha():
            yield [(c * run, 0.0)] if run < 3 else [(c, toxicity._DROP), (2 * c, toxicity._DROP)]
        else:
            kept = run if run < 3 else 1
            yield [(x * kept, toxicity._READ * run) for x in toxicity.LOOKALIKES.get(c, "")] + [(c * run, toxicity._KEEP)]


def test_decoding_is_the_cheapest_of_all_readings():
    rng = random.Random(9)
    costs = np.random.default_rng(9).uniform(0.05, 3, (28, 28, 28)).round(4).tolist()
    code = lambda c: ord(c) - 97 if "a" <= c <= "z" else 26
    for _ in range(300):
        span = "".join(rng.choice("abdot140!$|57") * rng.choice([1, 1, 1, 2, 3]) for _ in range(rng.randint(2, 6)))
        if rng.random() < 0.3:
            span = rng.choice("._*- ").join(rng.choice("abt14$") for _ in range(rng.randint(3, 6)))
        readings = []
        for path in itertools.product(*_choices(span)):
            text = "".join(x for x, _ in path)
            line = [27, 27, *map(code, text), 27]
            readings.append((sum(c for _, c in path) + sum(costs[a][b][c] for a, b, c in zip(line, line[1:], line[2:])), text))
        best = min(readings)
        found = toxicity.decode(span, costs)
        assert min(c for c, t in readings if t == found) <= best[0] + 1e-9, (span, found, best)
