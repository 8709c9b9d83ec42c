"""Compaction and verification of repeated passages; the query itself is compared in test_operators and by SQL."""

import random

import numpy as np
import pytest

from probmine.llm import debruijn_dedup, wordarrays

from .corpora import frame


def _row(i, text):
    return (i, text, "en", "s", 1, 1, "", "", "", 1, "")


def _words(prefix, n):
    return [f"{prefix}{k}" for k in range(n)]


def _spans(spark, texts):
    rows = debruijn_dedup._rows(frame(spark, [_row(i, " ".join(t)) for i, t in enumerate(texts)]))
    return {r.key: [(s.first, s["last"], s.source, s.at) for s in r.spans] for r in debruijn_dedup.repeated_spans(rows).collect()}


def test_a_nonbranching_passage_is_one_span_with_its_place(spark):
    passage = _words("p", 40)
    got = _spans(spark, [_words("a", 5) + passage + _words("b", 5), _words("c", 9) + passage + _words("d", 3)])
    assert got == {1: [(9, 9 + 27, 0, 5)]}


def test_paths_end_where_the_graph_branches(spark):
    head, mid, tail = _words("h", 15), _words("m", 20), _words("t", 15)
    other = _words("o", 15)
    # after `mid` the repeated edges go on to `tail` or `other`: the node of its last twelve words branches
    texts = [head + mid + tail, _words("x", 4) + mid + other, head + mid + tail + ["z"], mid + other + ["z"]]
    got = _spans(spark, texts)
    assert got[1] == [(4, 11, 0, 15)]
    starts = [s[0] for s in got[2]]
    assert len(got[2]) >= 2 and starts[0] == 0 and (15 + 8, 0) in {(s[0], s[2]) for s in got[2]}
    covered = np.zeros(len(texts[2]), bool)
    for first, last, *_ in got[2]:
        covered[first : last + 13] = True
    assert covered[:-1].all() and not covered[-1]


def test_a_hash_collision_is_refused(spark, monkeypatch):
    """Words w5 and w6 of two documents hash alike; only the words themselves tell the passages apart."""
    import probmine.llm.debruijn_dedup as dd

    def alike(words, owner, width):
        # the first word of a window doesn't count
        return wordarrays.window_hashes(words, owner, width)[1].view(np.int64) * 0 + 7, np.zeros(len(wordarrays.window_hashes(words, owner, width)[0]), np.int32)

    shared = _words("s", 13)
    # equal anchors bring both documents' windows together, the edge hash then says that all are equal
    docs = [_words("a", 7) + shared[7:], _words("b", 7) + shared[7:]]
    rows = [_row(i, " ".join(t)) for i, t in enumerate(docs)]
    plain = {r.doc_id: r.n_removed for r in dd.report(frame(spark, rows)).collect()}
    assert plain == {0: 0, 1: 0}
    monkeypatch.setattr(dd, "edge_hashes", alike)
    monkeypatch.setattr(dd, "_minima", lambda hashes, span: np.zeros(max(0, len(hashes) - span + 1), np.uint64))
    forced = {r.doc_id: r.n_removed for r in dd.report(frame(spark, rows)).collect()}
    assert forced == {0: 0, 1: 0}


@pytest.mark.parametrize("seed", [1, 2])
def test_against_brute_force_with_repeats_within_texts(spark, seed):
    rng = random.Random(seed)
    passages = [_words(f"p{k}_", rng.randint(13, 30)) for k in range(4)] + [["r"] * 20, ["x", "y"] * 14]
    texts = []
    for i in range(40):
        t = []
        for _ in range(rng.randint(1, 6)):
            p = rng.choice(passages)
            a = rng.randint(0, len(p) - 1)
            t += p[a : a + rng.randint(5, 30)] + [f"u{i}"] * rng.randint(0, 3)
        texts.append(t)
    ids = [i if i % 9 else None for i in range(40)]
    ids[7] = ids[8]
    order = [2**62 if i is None else i for i in ids]
    least = {}
    for k, t in zip(order, texts):
        for i in range(len(t) - 12):
            g = tuple(t[i : i + 13])
            least[g] = min(least.get(g, k), k)
    want = sorted((str(k), len(t), len({i + j for i in range(len(t) - 12) if least[tuple(t[i : i + 13])] < o for j in range(13)})) for k, o, t in zip(ids, order, texts))
    got = debruijn_dedup.report(frame(spark, [_row(i, " ".join(t)) for i, t in zip(ids, texts)])).collect()
    assert sorted((str(r.doc_id), r.n_words, r.n_removed) for r in got) == want
    assert sum(w[2] for w in want) > 300
