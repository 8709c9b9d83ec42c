"""Secrets of one kind of character, and values that reach past a base span."""

import functools
import math
import random

import pytest

from probmine.llm import secret_guesses

from .corpora import frame


@pytest.mark.parametrize("text, value", [("pwd = QzXwVtRkLmNp", "QzXwVtRkLmNp"), ("passphrase: Zebra!Quux-Flint", "Zebra!Quux-Flint"), ("pin code: 839201748261", "839201748261"), ("pass: walrus123456", "walrus123456")])
def test_guess_cost_alone_decides(text, value):
    assert [text[a:b] for _, a, b in secret_guesses.find(text)[1]] == [value]


@pytest.mark.parametrize("text", ["the secret ingredient is salt", "the password is important", "a token self-explanatory word", "pwd: password123", "password -> Important"])
def test_words_are_no_secrets(text):
    assert secret_guesses.find(text)[1] == []


def test_value_past_a_base_span_is_masked_whole():
    text = 'password = "hunter!secret99" and more'
    base, added = secret_guesses.find(text)
    assert [text[a:b] for _, a, b in base] == ['password = "hunter']
    assert [text[a:b] for _, a, b in added] == ["hunter!secret99"]


def test_marks_after_a_closing_quote_are_no_part_of_a_value():
    assert secret_guesses.find('token = "0c497b5014f705c0be648d68b816f88c"### and')[1] == []


def _least(value, guesser):
    """Least cost by trying every segmentation, the segments as the operator defines them."""
    per_char, low = secret_guesses._alphabet(value), value.lower()
    plain = low.translate(secret_guesses._LEET)
    n = len(value)

    def segments(i):
        for j in range(i + 1, n + 1):
            yield j, (j - i) * per_char, True
            part = low[i:j]
            rank = guesser.rank.get(part) or guesser.rank.get(plain[i:j])
            if j - i >= 3 and rank:
                yield j, math.log10(rank + 1) + 0.3 * (value[i:j] != part) + 0.3 * (part not in guesser.rank), False
            if (m := secret_guesses._WORD.match(value, i)) and m.end() == j:
                yield j, secret_guesses.WORD_LOG10_GUESSES + 0.3 * (value[i:j] != part), False
            for pattern, guesses in secret_guesses._DATES:
                if (m := pattern.match(value, i)) and m.end() == j:
                    yield j, guesses, False
            for unit in range(1, (j - i) // 2 + 1):
                copies, one = (j - i) // unit, value[i : i + unit]
                if one not in (one + one)[1:-1] and copies * unit == j - i and value[i:j] == value[i : i + unit] * copies and value[j : j + unit] != value[i : i + unit]:
                    yield j, (per_char if unit == 1 else _least(value[i : i + unit], guesser)) + math.log10(copies), False
            if j - i >= 3 and all(b in secret_guesses._NEAR.get(a, ()) for a, b in zip(part, part[1:])):
                yield j, math.log10(47) + (j - i - 1) * math.log10(2), False

    @functools.cache
    def rest(i, after_brute):
        if i == n:
            return 0.0
        step = math.log10(2 + i) if i else 0.0
        return min((step + cost + rest(j, brute) for j, cost, brute in segments(i) if not (brute and after_brute)), default=math.inf)

    return rest(0, False)


def test_cost_is_the_least_over_all_segmentations():
    rng = random.Random(2)
    guesser = secret_guesses.Guesser(["walrus", "lamp", "tree"])
    pieces = ["walrus", "Lamp", "tr33", "2019", "0412", "qwe", "asdf", "aaa", "x7", "x7x7", "!", "Zq", "pass", "12"]
    for _ in range(120):
        value = "".join(rng.choice(pieces) for _ in range(rng.randint(1, 4)))[:11]
        assert guesser.cost(value) == pytest.approx(_least(value, guesser)), value


def test_weak_and_strong_values_come_out_differently(spark):
    weak = ["pwd: lampshade", "pwd = abcabcabcabcabc", "passphrase: qwertyuiop", "pwd: 12.04.1987", "credential: aaaaaaaaaaaaaaaaaa", "pwd: lampLAMPshade"]
    strong = ["pwd: vT9#kd2Lq0", "passphrase: lampshade-violet-otter", "bearer k9Vq2ZtR7mWx", "pin code: 839201748261"]
    prose = "the lampshade and the violet otter had a lamp in the shade " * 5
    data = [(i, f"{prose}\n{t}\n", "en", "s", 1, 1, "", "", "", 1, "") for i, t in enumerate(weak + strong)]
    got = {r.doc_id: r.spans for r in secret_guesses.report(frame(spark, data)).collect()}
    assert [i for i in sorted(got) if "guessed" in got[i]] == list(range(len(weak), len(data)))
    # the corpus decides what is a word
    assert secret_guesses.Guesser(["lampshade"]).cost("lampshade") < 3 < secret_guesses.guess_cost("lampshade")


def test_long_values_are_costed_whole():
    rng = random.Random(4)
    assert secret_guesses.guess_cost("ab" * 5000) < 8 < secret_guesses.guess_cost("ab" * 5000 + "".join(rng.choice("qzxvk0918#") for _ in range(12)))
