"""Toxicity by noisy-channel deobfuscation.

1. A character trigram model is counted over all documents.
2. Spans that may hide words (letters among digits or signs, a letter three or more times in a row,
   single characters with separators between them) become lattices: a character stands for itself or
   for the letters it may replace, a run for one or two of its letter, separators vanish. The Viterbi
   path under trigram costs plus channel costs is the restored span; all other text has one path. Every
   text is searched for such spans; a plain word before a final "!" stays beside its restored form.
3. Restored texts are scored by a logistic model over words and word beginnings that tell toxic from
   other labelled training documents.

Labels come only from rows whose crc32(doc_id as text) leaves a remainder mod 5. The classifier sees
about FIT_ROWS labelled rows, chosen by the hash of their id. Defined results: null and empty
texts score the model's prior; a very long text is restored and scored whole; other columns are ignored; labels that are null or double are ignored beyond the first by value;
without labels of both kinds the score is 0; equal rows get equal scores.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import corpus

#: Labelled rows that the classifier is fitted on: all of them, or a share of 0.95 times as many by the hash of their id.
FIT_ROWS = 8000
_SHARES = 1 << 40
#: Features of the classifier, and documents that a feature must occur in.
FEATURES = 400
LEAST_DOCS = 4
PREFIXES = range(4, 8)
MODULUS = 5
#: Spans remembered by a worker.
REMEMBERED = 200_000

#: Signs and the letters they may stand for.
LOOKALIKES = {"4": "a", "@": "a", "8": "b", "(": "c", "3": "e", "6": "g", "9": "g", "1": "il", "!": "i", "|": "il", "0": "o", "$": "s", "5": "s", "7": "t", "+": "t", "2": "z"}
_SEPARATORS = " ._*-"
_SIGNS = re.escape("".join(LOOKALIKES))
_SUSPECT = re.compile(
    rf"(?<!\S)(?=[{_SIGNS}]*[a-z])[a-z]*[{_SIGNS}][a-z{_SIGNS}]*[a-z][a-z{_SIGNS}]*|(?<!\S)[a-z]{{2,}}[{_SIGNS}][a-z{_SIGNS}]*|[a-z]*([a-z])\1\1[a-z]*|(?<!\S)[a-z{_SIGNS}](?:[{re.escape(_SEPARATORS)}][a-z{_SIGNS}]){{2,}}(?![^\s.,;:!?])"
)

_SYMBOLS = 28  # a to z, other, boundary
_CODE = np.full(256, 26, np.uint8)
_CODE[97:123] = np.arange(26)
_CODE[65:91] = np.arange(26)
_CODE[[32, 9, 10, 11, 12, 13]] = 27


def trigram_costs(docs: DataFrame) -> np.ndarray:
    """-log10 of each symbol after two others, counted over all documents; 28**3 cells."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(_SYMBOLS**3, np.int64)
        for part in corpus.slices(batches):
            data, bounds = corpus.text_bytes(part.column(0))
            code = np.full(len(data) + len(bounds) + 2, 27, np.int32)
            code[2 + np.arange(len(data)) + np.searchsorted(bounds[1:], np.arange(len(data)), side="right")] = _CODE[data]
            cells += np.bincount((code[:-2] * _SYMBOLS + code[1:-1]) * _SYMBOLS + code[2:], minlength=len(cells))
        full = np.flatnonzero(cells)
        yield pa.RecordBatch.from_arrays([pa.array(full), pa.array(cells[full])], names=["cell", "n"])

    rows = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(count, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect()
    counts = np.full(_SYMBOLS**3, 0.1)
    for r in rows:
        counts[r.cell] += r.n
    counts = counts.reshape(_SYMBOLS, _SYMBOLS, _SYMBOLS)
    return -np.log10(counts / counts.sum(axis=2, keepdims=True))


#: Channel costs in log10: a sign read as a letter, a sign kept, a repeated letter dropped.
_READ, _KEEP, _DROP = 0.5, 2.5, 0.3


def decode(span: str, costs) -> str:
    """Viterbi path through the lattice of a lower-case span; `costs` as nested lists."""
    pieces: list[tuple[str, list[tuple[str, float]]]] = []
    separated = len(span) > 4 and all(c in _SEPARATORS for c in span[1::2])
    i = 0
    while i < len(span):
        c = span[i]
        if separated and i % 2:
            i += 1
            continue
        k = i + 1
        while k < len(span) and span[k] == c and not separated:
            k += 1
        run = k - i
        if c.isalpha():
            choices = [(c * run, 0.0)] if run < 3 else [(c, _DROP), (c * 2, _DROP)]
        else:
            choices = [(letter * (run if run < 3 else 1), _READ * run) for letter in LOOKALIKES.get(c, "")] + [(c * run, _KEEP)]
        pieces.append((c, choices))
        i = k
    paths = {(27, 27): (0.0, "")}
    for _, choices in pieces:
        after: dict = {}
        for (a, b), (cost, text) in paths.items():
            for chars, channel in choices:
                x, y, total = a, b, cost + channel
                for ch in chars:
                    code = ord(ch) - 97 if "a" <= ch <= "z" else 26
                    total += costs[x][y][code]
                    x, y = y, code
                if (x, y) not in after or total < after[x, y][0]:
                    after[x, y] = (total, text + chars)
        paths = after
    return min((cost + costs[a][b][27], text) for (a, b), (cost, text) in paths.items())[1]


@dataclass
class Restorer:
    """Restored form of a text; remembers spans it has decoded."""

    costs: list
    seen: dict = field(default_factory=dict)

    def __getstate__(self):
        return {"costs": self.costs, "seen": {}}

    def _span(self, m: re.Match) -> str:
        span = m.group()
        if span not in self.seen:
            if len(self.seen) > REMEMBERED:
                self.seen.clear()
            found = decode(span, self.costs)
            # "!" after a plain word may be a letter or a mark: both readings stay
            self.seen[span] = f"{found} {span}" if found != span and span[-1] == "!" and span.rstrip("!").isalpha() else found
        return self.seen[span]

    def __call__(self, text: str) -> str:
        return _SUSPECT.sub(self._span, text.lower())


_STRIP = ".,;:!?\"'()[]{}*#$%&|<>-"


def features_of(restored: str) -> set[str]:
    """Words as =word, beginnings as ^start, of a restored text."""
    found = set()
    for word in {w.strip(_STRIP) for w in set(restored.split())}:
        if len(word) >= 3:
            found.add("=" + word)
            found.update("^" + word[:k] for k in PREFIXES if k <= len(word))
    return found


@dataclass
class Model:
    """Restorer, features with weights, and the intercept."""

    restorer: Restorer
    weights: dict[str, float]
    intercept: float

    def __post_init__(self):
        self._matcher = None

    def __getstate__(self):
        return self.__dict__ | {"_matcher": None}

    def present(self, restored: str) -> set[str]:
        """Features of the model in a restored text, by one automaton pass."""
        if self._matcher is None:
            self._matcher = ahocorasick.Automaton()
            forms: dict[str, list[str]] = {}
            for f in self.weights:
                forms.setdefault(f[1:], []).append(f)
            for form, names in forms.items():
                self._matcher.add_word(form, (form, names))
            self._matcher.make_automaton()
        found: set[str] = set()
        n = len(restored)
        for last, (form, names) in self._matcher.iter(restored):
            at = last - len(form)
            if at >= 0 and not (restored[at].isspace() or restored[at] in _STRIP):
                continue
            whole = last + 1 == n or restored[last + 1].isspace() or restored[last + 1] in _STRIP
            found.update(f for f in names if f[0] == "^" or whole)
        return found

    def score(self, text: str) -> float:
        z = self.intercept
        if self.weights:
            z += sum(self.weights[f] for f in sorted(self.present(self.restorer(text))))
        return 1.0 / (1.0 + math.exp(-max(-40.0, min(40.0, z))))


def _fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.2, rounds: int = 30) -> tuple[np.ndarray, float]:
    """Ridge logistic regression by Newton steps; the intercept isn't penalised."""
    x1 = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(x1.shape[1])
    penalty = np.full(len(w), ridge)
    penalty[-1] = 1e-6
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x1 @ w, -30, 30)))
        grad = x1.T @ (p - y) + penalty * w
        hess = (x1 * (p * (1 - p) + 1e-9)[:, None]).T @ x1 + np.diag(penalty)
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return w[:-1], float(w[-1])


def _gain(toxic: Column, other: Column, n_toxic: int, n_other: int) -> Column:
    """Likelihood-ratio statistic of a feature's two document counts."""
    share = (toxic + other) / F.lit(n_toxic + n_other)
    total = F.lit(0.0)
    for seen, n in ((toxic, n_toxic), (other, n_other)):
        for k, q in ((seen, share), (F.lit(n) - seen, 1 - share)):
            total = total + F.when((k > 0) & (q > 0), k * F.log(k / (F.lit(n) * q))).otherwise(0.0)
    return 2 * total


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS, features: int = FEATURES) -> Model:
    restorer = Restorer(trigram_costs(docs).round(4).tolist())
    marked = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where("doc_id is not null and toxic in (0, 1)")
    marked = marked.where(~corpus.held_out("doc_id", MODULUS)).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    marked = corpus.stored(marked, "marked")
    share = int(min(1.0, 0.95 * fit_rows / max(1, marked.count())) * _SHARES)
    sample = marked.where(F.pmod(F.xxhash64("doc_id"), F.lit(_SHARES)) < share)

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).to_pylist()
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array([sorted(features_of(restorer(t or ""))) for t in texts], pa.list_(pa.string()))], names=["doc_id", "toxic", "found"])

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = texts.join(F.broadcast(sample), "doc_id").dropDuplicates(["doc_id"]).select("doc_id", "text", "toxic")
    found = corpus.stored(rows.mapInArrow(extract, "doc_id long, toxic int, found array<string>"), "features")
    sizes = {r.toxic: r["count"] for r in found.groupBy("toxic").count().collect()}
    n_toxic, n_other = sizes.get(1, 0), sizes.get(0, 0)
    if not n_toxic or not n_other:
        return Model(restorer, {}, -40.0)
    counts = found.select("toxic", F.explode("found").alias("f")).groupBy("f").agg(F.sum("toxic").alias("t"), F.count(F.lit(1)).alias("n")).where(F.col("n") >= LEAST_DOCS)
    # only features more common among toxic documents, the likeliest to tell them apart first
    lift = counts.where(F.col("t") * F.lit(n_toxic + n_other) > F.col("n") * F.lit(2 * n_toxic))
    ranked = lift.withColumn("gain", _gain(F.col("t"), F.col("n") - F.col("t"), n_toxic, n_other)).orderBy(F.desc(F.round("gain", 9)), "f").limit(features).collect()
    names = [r.f for r in ranked]
    column = {f: i for i, f in enumerate(names)}
    data = found.select("doc_id", "toxic", F.array_intersect("found", F.array(*map(F.lit, names)) if names else F.array().cast("array<string>")).alias("found")).orderBy("doc_id").collect()
    x = np.zeros((len(data), len(names)))
    for i, r in enumerate(data):
        x[i, [column[f] for f in r.found]] = 1
    w, b = _fit_logistic(x, np.array([r.toxic for r in data], float))
    return Model(restorer, {f: round(float(v), 6) for f, v in zip(names, w) if abs(v) > 1e-3}, round(b, 6))


def report(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score and predicted of every document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = np.array([model.score(t or "") for t in batch.column(2).to_pylist()], float)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(scores), pa.array((scores >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), corpus.held_out("doc_id", MODULUS).alias("held_out"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
