from collections import Counter, defaultdict

import corpus_pipeline
import numpy as np

from probmine.llm import corpus, packing, quality_cascade, secret_guesses, simhash_ball, source_mix

from .corpora import WORDS, empty, frame
from .test_near_copies import _jaccard


def test_stages_keep_the_columns_and_run_in_order(spark, tmp_path):
    docs = frame(spark)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = corpus.stored(stage(spark, docs, str(tmp_path)), name)
        assert out.columns == docs.columns
        docs = out
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "near_copies", "secret_scan", "mix_sources", "pack"]
    pieces = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert pieces and all(len(r.ids) == r.length for r in pieces)


def _good(i, extra=""):
    """A text that every quality rule accepts."""
    return " ".join(f"word{(i * 37 + k * k) % 997}" for k in range(60)) + extra


def test_an_empty_table_runs_through(spark, tmp_path):
    empty(spark).write.parquet(f"{tmp_path}/documents.parquet")
    docs = empty(spark)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, str(tmp_path))
        assert docs.count() == 0
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_hard_rows_have_their_defined_results(spark, tmp_path):
    long = " ".join(f"w{k}x" for k in range(200_000))
    data = [(i, _good(i), "en", "s", 1, 1, "", "", "", 1, "") for i in range(12)]
    data += [(20, None, None, None, None, None, None, None, None, None, None), (21, "", "en", "s", 0, 1, "", "", "", 1, ""), (22, long, "en", None, 1, 1, "", "", "", 1, "")]
    data += [(23, _good(3), "en", "s", 1, 1, "", "", "", 1, ""), data[5], (None, _good(50), "en", "s", 1, 1, "", "", "", 1, "")]
    data += [(24, _good(60, " pwd: vT9#kd2Lq0"), "en", "t", 1, 1, "", "", "", 1, "")]
    docs = frame(spark, data)
    kept = quality_cascade.accepted(docs)
    assert Counter(r.doc_id for r in kept.collect()) == Counter([*range(12), 22, 23, 5, None, 24])
    one = corpus.stored(simhash_ball.deduplicated(kept), "t")
    assert Counter(r.doc_id for r in one.collect()) == Counter([*range(12), 22, None, 24])
    clean = corpus.stored(corpus_pipeline.secret_scan(spark, one, ""), "t")
    by = {r.doc_id: r for r in clean.collect()}
    assert by[24].text.endswith(" pwd: [SECRET]") and by[24].n_chars == len(by[24].text) and by[3].text == _good(3)
    mix = corpus.stored(source_mix.materialised(clean), "t")
    want = sum(r.taken for r in source_mix.mixed(clean).collect())
    assert mix.columns == docs.columns and sum(len(WORDS.findall(r.text)) for r in mix.collect()) == want
    pieces = packing.packed(mix, with_ids=True).collect()
    ids = defaultdict(int)
    for r in pieces:
        ids[r.sequence_id] += r.length
    assert all(n & (n - 1) == 0 and n <= packing.WINDOW for n in ids.values())
    tokenizer = packing.WordTokenizer(packing.tokenizer_path())
    assert sum(ids.values()) == sum(len(x) // 4 + 1 for x in tokenizer.encode([r.text for r in mix.collect()]))


def test_clashing_names(spark):
    docs = frame(spark).selectExpr("*", "1 as _mix_id", "2 as _mixid", "3 as sk", "4 as component_id", "5 as spans", "6 as part", "7 as v", "8 as first")
    for stage in (quality_cascade.accepted, simhash_ball.deduplicated, secret_guesses.redacted, source_mix.materialised):
        assert stage(docs).columns == docs.columns and stage(docs).count() > 0
    assert packing.packed(docs).count() > 0


def test_stages_against_brute_force(spark):
    """Quality by the rules' own words, near copies by all pairs, on the same rows."""
    rng = np.random.default_rng(6)
    body = [f"t{int(k)}" for k in rng.integers(0, 400, 3000)]
    texts = [" ".join(body[i * 40 : i * 40 + 120]) for i in range(60)] + [" ".join(body[i * 40 : i * 40 + 118]) + " end of" for i in range(0, 60, 3)] + ["! " * 50, "# $ % word " * 20, "short text", "same line\n" * 30]
    docs = frame(spark, [(i, t, "en", f"s{i % 3}", len(t), 1, "", "", "", 1, "") for i, t in enumerate(texts)])

    def fine(t):
        w = WORDS.findall(t)
        grams = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
        again = {i + k for i in range(len(w) - 7) if grams[tuple(w[i : i + 8])] > 1 for k in range(8)}
        lines = [x for x in t.split("\n") if WORDS.findall(x)]
        chars = sum(map(len, w))
        return not (len(w) < 20 or 100 * len(again) > 30 * len(w) or 10 * sum(t.count(c) for c in "#*$%&|<>") > len(w) or 2 * t.count("!") > len(w) or not 2 * len(w) <= chars <= 14 * len(w) or 2 * (len(lines) - len(set(lines))) > len(lines))

    good = [i for i, t in enumerate(texts) if fine(t)]
    assert sorted(r.doc_id for r in corpus_pipeline.quality_rules(spark, docs, "").collect()) == good and len(good) < len(texts)
    least = {i: i for i in good}
    links = [(i, j) for i in good for j in good if i < j and _jaccard(texts[i], texts[j]) >= 0.8]
    for _ in good:
        for i, j in links:
            least[j] = least[i] = min(least[i], least[j])
    want = [i for i in good if least[i] == i]
    got = sorted(r.doc_id for r in corpus_pipeline.near_copies(spark, docs.where(docs.doc_id.isin(good)), "").collect())
    assert got == want and len(want) < len(good)
