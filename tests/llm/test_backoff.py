"""Language-model scores against an explicit automaton that walks one token at a time."""

import math
import zlib
from collections import Counter

import numpy as np
import pytest

from probmine.llm import backoff_lm

from .corpora import WORDS, frame, rows

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def _tokens(text):
    return [w.encode() for w in WORDS.findall((text or "").translate(LOWER))] + [None]


def _held(doc_id):
    return zlib.crc32(("" if doc_id is None else str(doc_id)).encode()) % 10 == 0


class Plain:
    """States as tuples of tokens, arcs and failure arcs in dictionaries; bytes counted by loops."""

    def __init__(self, texts):
        self.grams = Counter()
        self.cells = Counter()
        for tokens in texts:
            line = ["start", *tokens]
            for i in range(1, len(line)):
                for k in (1, 2, 3):
                    if i - k + 1 >= 0:
                        self.grams[tuple(line[i - k + 1 : i + 1])] += 1
            for w in tokens[:-1]:
                self.cells.update(self._cells(w))
        self.ends = len(texts)
        words = {g: n for g, n in self.grams.items() if len(g) == 1 and g[0] is not None}
        self.n, self.v = sum(words.values()), len(words)

    @staticmethod
    def _cells(word):
        kinds = [0, 0, *(int(backoff_lm._CLASS[b]) for b in word)]
        return [(kinds[i], kinds[i + 1], b) for i, b in enumerate([*word, 32])]

    def byte(self, older, before, b):
        p = 1 / 256
        for matches in (lambda c: True, lambda c: c[1] == before, lambda c: c[:2] == (older, before)):
            seen = Counter()
            for c, n in self.cells.items():
                if matches(c):
                    seen[c[2]] += n
            if seen:
                p = (seen[b] + len(seen) * p) / (sum(seen.values()) + len(seen))
        return p

    def alone(self, token):
        stay = self.n / (self.n + self.ends) if self.n + self.ends else 0.5
        if token is None:
            return 1 - stay
        spelled = math.prod(self.byte(*c) for c in self._cells(token))
        if not self.n:
            return stay * spelled
        return stay * (max(self.grams[(token,)] - 0.5, 0) / self.n + 0.5 * self.v / self.n * spelled)

    def arc(self, state, token):
        if not state:
            return self.alone(token)
        seen = self.ends if state == ("start",) else self.grams[state]
        prior = backoff_lm.PRIOR[len(state) + 1]
        failure = prior / (seen + prior)
        return self.grams[(*state, token)] / (seen + prior) + failure * self.arc(state[1:], token)

    def score(self, tokens):
        state, total = ("start",), 0.0
        for token in tokens:
            total += math.log10(self.arc(state, token))
            state = (*state, token)[-2:]
        return total


def test_scores_equal_an_explicit_automaton(spark, monkeypatch):
    monkeypatch.setattr(backoff_lm, "BLOCK_BYTES", 9000)
    monkeypatch.setattr(backoff_lm, "BUCKET_BYTES", 5000)
    data = rows(n=40) + [(200, "Ünd then / " * 9 + "日本 " * 3, "en", "s", 1, 1, "", "", "", 1, "")]
    got = backoff_lm.report(frame(spark, data).repartition(3)).collect()
    train = [_tokens(t) for i, t, *_ in data if not _held(i)]
    plain, counts = Plain(train), Counter(x for t in train for x in t)
    n, v = sum(counts.values()), len(counts)
    cache = {}
    want = []
    for doc_id, text, *_ in data:
        t = _tokens(text)
        base = sum(math.log10((counts[x] + 0.1) / (n + 0.1 * (v + 1))) for x in t)
        key = tuple(t)
        if key not in cache:
            cache[key] = plain.score(t) if len(t) < 80 else None
        want.append((str(doc_id), _held(doc_id), len(t), sum(counts[x] > 0 for x in t), n, base, cache[key]))
    got = sorted(((str(r.doc_id), r.held_out, r.n_tokens, r.n_known, r.train_tokens, r.base_score, r.score) for r in got), key=lambda r: (r[0], r[2]))
    want.sort(key=lambda r: (r[0], r[2]))
    assert len(got) == len(want) and sum(w[-1] is not None for w in want) > 12
    for g, w in zip(got, want):
        assert g[:5] == w[:5] and g[5] == pytest.approx(w[5], abs=1e-6)
        assert w[6] is None or g[6] == pytest.approx(w[6], abs=1e-3)


def test_every_state_sums_to_one():
    train = [_tokens(t) for t in ("a b a c", "b a", "a b a b", "")]
    plain = Plain(train)
    kinds = [b"a", b"b", b"c", None]
    left = 1 - sum(math.prod(plain.byte(*c) for c in plain._cells(w)) for w in kinds[:3])
    stay = plain.n / (plain.n + plain.ends)
    for state in ((), ("start",), (b"a",), (b"b", b"a"), ("start", b"b"), (b"zz",)):
        unseen = stay * 0.5 * plain.v / plain.n * left
        for k in range(1, len(state) + 1):
            part = state[-k:]
            prior, seen = backoff_lm.PRIOR[k + 1], plain.ends if part == ("start",) else plain.grams[part]
            unseen *= prior / (seen + prior)
        assert sum(plain.arc(state, w) for w in kinds) + unseen == pytest.approx(1.0)
    logs = backoff_lm.spelling(np.random.default_rng(3).integers(0, 4, backoff_lm.CLASSES**2 * 256).astype(float))
    assert (10.0 ** logs.reshape(-1, 256)).sum(axis=1) == pytest.approx(1.0, abs=1e-4)


def test_word_order_counts(spark):
    text = "one two three four five six seven eight nine ten eleven twelve"
    rng = np.random.default_rng(1)
    data = [(i, text if i != 10 else " ".join(rng.permutation(text.split())), "en", "s", 1, 1, "", "", "", 1, "") for i in range(40)]
    got = {r.doc_id: r for r in backoff_lm.report(frame(spark, data)).collect()}
    assert got[11].score > got[10].score + 5 and got[11].base_score == pytest.approx(got[10].base_score)


def test_a_text_longer_than_a_block(spark, monkeypatch):
    monkeypatch.setattr(backoff_lm, "BLOCK_BYTES", 1 << 16)
    long = "Some words again, and then some more. " * 40_000
    data = [(i, t, "en", "s", 1, 1, "", "", "", 1, "") for i, t in enumerate([long, "x" * 2_000_000, "short", long])]
    got = {r.doc_id: r for r in backoff_lm.report(frame(spark, data)).collect()}
    assert [got[i].n_tokens for i in range(4)] == [280_001, 2, 2, 280_001]
    assert got[0].score == pytest.approx(got[3].score)


def test_without_training_texts(spark):
    held = next(i for i in range(100) if _held(i))
    got = backoff_lm.report(frame(spark, [(held, "ab", "en", "s", 1, 1, "", "", "", 1, "")])).collect()[0]
    assert got.train_tokens == 0 and got.score == pytest.approx(2 * math.log10(0.5) + 3 * math.log10(1 / 256), abs=1e-4)
