"""Near copies against brute force: added and cut passages, scattered edits, crowded keys."""

import random

import numpy as np
from pyspark.sql import functions as F

from probmine.llm import components, simhash_ball

from .corpora import frame


def _row(i, text):
    return (i, text, "en", "s", len(text), 1, "", "", "", 1, "")


def _shingles(text):
    w = text.split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or {tuple(w)}


def _jaccard(a, b):
    a, b = _shingles(a), _shingles(b)
    return len(a & b) / len(a | b)


def _kept(data):
    """Ids that are the smallest of their component of pairs at 0.8 or more."""
    least = {i: i for i, *_ in data}
    links = [(a[0], b[0]) for k, a in enumerate(data) for b in data[:k] if _jaccard(a[1], b[1]) >= 0.8]
    for _ in data:
        for a, b in links:
            least[a] = least[b] = min(least[a], least[b])
    return {i for i, v in least.items() if i == v}


def _variants(rng, n):
    vocabulary = ["w" + str(k) for k in range(3000)]
    word = lambda: vocabulary[min(int(rng.paretovariate(0.7)), 2999)]
    texts = []
    for _ in range(n):
        body = [word() for _ in range(200)]
        extra = [word() for _ in range(39)]
        cut = rng.randrange(200)
        edited = list(body)
        for at in rng.sample(range(200), 4):
            edited[at] = word()
        loose = list(body)
        for at in rng.sample(range(200), 16):
            loose[at] = word()
        texts += [body, body[:cut] + extra + body[cut:], body[: cut // 2] + body[cut // 2 + 36 :], edited, loose]
    return [_row(i, " ".join(t)) for i, t in enumerate(texts)]


def test_added_cut_and_edited_copies(spark):
    data = _variants(random.Random(3), 30)
    assert {r.doc_id for r in simhash_ball.deduplicated(frame(spark, data)).collect()} == _kept(data)


def test_all_links_of_a_crowded_key_are_found(spark, monkeypatch):
    monkeypatch.setattr(simhash_ball, "PAIR_BLOCK", 7, raising=False)
    data = [_row(-1, "a lone text " * 3)] + _variants(random.Random(4), 12)
    docs = frame(spark, data)
    prints = simhash_ball.wide_prints(docs).withColumnRenamed("doc_id", "first")
    roots = components.stars(simhash_ball.near_links(prints.withColumn("keys", F.array(F.lit(1).cast("long"))), docs))
    assert {i for i, *_ in data} - {r.u for r in roots.collect()} == _kept(data)


def test_balls_propose_near_copies_without_tables(spark, monkeypatch):
    """Each text has table keys of its own here, so only the fingerprints' balls can bring a pair together."""
    import xxhash

    def lonely(shingles):
        first = xxhash.xxh64_intdigest(shingles.tobytes())
        return np.array([first + k & (1 << 63) - 1 for k in range(simhash_ball.TABLES)], np.int64)

    rng = random.Random(5)
    texts = []
    for i in range(40):
        words = [f"v{rng.randrange(5000)}" for _ in range(900)]
        texts += [words, words[:-1] + ["end"], words[1:]]
    data = [_row(i, " ".join(t)) for i, t in enumerate(texts)]
    docs = frame(spark, data)
    prints = [simhash_ball.set_print(s) for s in simhash_ball.shingle_sets([t[1].encode() for t in data])]
    near = {(a, b) for a in range(len(data)) for b in range(a) if (prints[a] ^ prints[b]).bit_count() <= 2 and _jaccard(data[a][1], data[b][1]) >= 0.8}
    least = list(range(len(data)))
    for _ in range(3):
        for a, b in near:
            least[a] = least[b] = min(least[a], least[b])
    # tables are replaced where the keys are made; the blocks and checks are those of the stage
    wide = simhash_ball.wide_prints(docs).toPandas()
    sets = simhash_ball.shingle_sets([t[1].encode() for t in data])
    wide["keys"] = [np.concatenate([simhash_ball.ball_keys(s), lonely(s)]).tolist() for s in (sets[i] for i in wide["doc_id"])]
    texts = spark.createDataFrame(wide.rename(columns={"doc_id": "first"}), "first long, same long, also long, size long, keys array<long>")
    gone = {r.u for r in components.stars(simhash_ball.near_links(texts, docs)).collect()}
    assert len(near) > 40 and {i for i in range(len(data)) if least[i] != i} == gone
    kept = {r.doc_id: list(r["keys"]) for r in simhash_ball.wide_prints(docs).collect()}
    assert all(set(kept[a][:65]) & set(kept[b][:65]) for a, b in near)
