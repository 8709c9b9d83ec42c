"""Quality rules as a short-circuit cascade.

Each rule looks at measures of a document. A task takes its first slice of documents as its sample, times each
rule on it by itself and counts what it rejects, and runs the rules in order of rejections per second: no job, no
text on the driver, and a partition of another kind has an order of its own. A document leaves at the first
rule that rejects it: later measures are taken of survivors only, and what was found out about words is carried
along. `report`, which owes base measures of all documents, takes those of the rejected ones afterwards, so that each measure
is taken once a document. The order changes the cost, never the verdict.

Defined results: a null or empty text has no words and is rejected by `too_short`; ties in rank keep
the order of RULES; repeated rows are judged one by one; a very long text is a slice of its own and judged whole;
an empty table gives an empty result; other columns are carried along by `accepted` and ignored by `report`.
"""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import corpus
from . import wordarrays as wa

#: Documents of a task's first slice that its estimates of cost and selectivity see at most.
SAMPLE_DOCS = 1000
MIN_WORDS = 20
REPEAT_WINDOW = 8

_SYMBOL = np.isin(np.arange(256), np.frombuffer(b"#*$%&|<>", np.uint8))
_SHOUT = np.arange(256) == ord("!")


class Measures:
    """Measures of some texts of a slice, each taken when first asked for; `taken` counts the texts that each was taken of."""

    def __init__(self, texts: pa.Array):
        self.data, self.bounds = corpus.text_bytes(texts)
        self.n = len(texts)
        self.rows = np.arange(self.n)
        self.taken: Counter = Counter()
        self._kept: dict[str, object] = {}
        self._home: tuple[wa.RangeHash, np.ndarray] | None = None  # a hasher of more texts, and how far back there each text starts

    def survivors(self, keep: np.ndarray) -> Measures:
        """The same for the texts where `keep` is true: bytes are cut out, words and measures filtered."""
        out = object.__new__(Measures)
        sizes = np.diff(self.bounds)
        out.data = self.data[np.repeat(keep, sizes)]
        out.bounds = np.concatenate([[0], np.cumsum(sizes[keep])])
        out.n, out.rows, out.taken = int(keep.sum()), self.rows[keep], self.taken
        moved = self.bounds[:-1][keep] - out.bounds[:-1]
        out._kept = {k: v[keep] for k, v in self._kept.items() if k in MEASURES}
        for name in ("words", "lines"):
            if name in self._kept:
                *ranges, owner = self._kept[name]
                own = keep[owner]
                place = (np.cumsum(keep) - 1)[owner[own]]
                out._kept[name] = (*(x[own] - moved[place] if name == "words" else x[own] for x in ranges), place)
        out._home = None
        if self._home is not None or "hasher" in self._kept:
            hasher, back = self._home or (self._kept["hasher"], np.zeros(self.n, np.int64))
            out._home = (hasher, back[keep] + moved)
        return out

    def __getitem__(self, name: str) -> np.ndarray:
        if name not in self._kept:
            self._kept[name] = getattr(self, "_" + name)()
            if name in MEASURES:
                self.taken[name] += self.n
        return self._kept[name]

    def _words(self):
        return wa.word_bounds(self.data, self.bounds)

    def _hasher(self):
        return wa.RangeHash(self.data)

    def _hashes(self, starts: np.ndarray, ends: np.ndarray, owner: np.ndarray) -> np.ndarray:
        if self._home is not None:
            hasher, back = self._home
            return hasher.of(starts + back[owner], ends + back[owner])
        return self["hasher"].of(starts, ends)

    def _n_words(self):
        return np.bincount(self["words"][2], minlength=self.n)

    def _word_chars(self):
        return wa.per_text(~wa.IS_SPACE[self.data] & ((self.data & 0xC0) != 0x80), self.bounds)

    def _n_symbols(self):
        return wa.per_text(_SYMBOL[self.data], self.bounds)

    def _n_shouts(self):
        return wa.per_text(_SHOUT[self.data], self.bounds)

    def _lines(self):
        """Lines with a word: their hashes and text numbers."""
        breaks = np.flatnonzero(self.data == 10)
        starts = np.unique(np.concatenate([self.bounds[:-1], breaks + 1]))
        starts = starts[starts < len(self.data)]
        if not len(starts):
            return np.zeros(0, np.uint64), np.zeros(0, np.int64)
        stops = np.append(starts[1:], len(self.data))
        ends = stops - (self.data[stops - 1] == 10)
        words = np.concatenate([[0], np.cumsum(~wa.IS_SPACE[self.data])])
        full = words[ends] > words[starts]
        starts, ends = starts[full], ends[full]
        owner = np.searchsorted(self.bounds, starts, side="right") - 1
        return self._hashes(starts, ends, owner), owner

    def _n_lines(self):
        return np.bincount(self["lines"][1], minlength=self.n)

    def _n_dup_lines(self):
        hashes, owner = self["lines"]
        order = np.lexsort((hashes, owner))
        same = (owner[order][1:] == owner[order][:-1]) & (hashes[order][1:] == hashes[order][:-1])
        return np.bincount(owner[order][1:][same], minlength=self.n)

    def _n_repeat_words(self):
        starts, ends, owner = self["words"]
        at, hashes = wa.window_hashes(self._hashes(starts, ends, owner), owner, REPEAT_WINDOW)
        order = np.lexsort((hashes, owner[at]))
        own, h = owner[at][order], hashes[order]
        same = (own[1:] == own[:-1]) & (h[1:] == h[:-1])
        again = np.zeros(len(at), bool)
        again[1:] |= same
        again[:-1] |= same
        hit = wa.covered(at[order][again], REPEAT_WINDOW, len(starts))
        return np.bincount(owner[hit], minlength=self.n)


#: Base measures, which `report` gives for every document, and all measures.
BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
MEASURES = (*BASE, "n_shouts", "n_lines")


@dataclass(frozen=True)
class Rule:
    name: str

    def rejects(self, m: Measures) -> np.ndarray:
        return _REJECTS[self.name](m)


_REJECTS = {
    "too_short": lambda m: m["n_words"] < MIN_WORDS,
    "repeated_passages": lambda m: 100 * m["n_repeat_words"] > 30 * m["n_words"],
    "symbols": lambda m: 10 * m["n_symbols"] > m["n_words"],
    "shouting": lambda m: 2 * m["n_shouts"] > m["n_words"],
    "word_length": lambda m: (m["word_chars"] < 2 * m["n_words"]) | (m["word_chars"] > 14 * m["n_words"]),
    "repeated_lines": lambda m: 2 * m["n_dup_lines"] > m["n_lines"],
}
RULES = [Rule(name) for name in _REJECTS]


@dataclass(frozen=True)
class Estimate:
    name: str
    seconds_per_doc: float
    rejected: float

    @property
    def rank(self) -> float:
        return self.rejected / max(self.seconds_per_doc, 1e-9)


def estimates(texts: pa.Array, rules: list[Rule] = RULES, sample_docs: int = SAMPLE_DOCS) -> list[Estimate]:
    """Cost and selectivity of each rule by itself, on at most the first `sample_docs` texts."""
    texts = texts.slice(0, sample_docs)
    found = []
    for rule in rules:
        began = time.perf_counter()
        bad = int(rule.rejects(Measures(texts)).sum())
        took = time.perf_counter() - began
        found.append(Estimate(rule.name, took / max(1, len(texts)), bad / max(1, len(texts))))
    return found


def ordered(texts: pa.Array, rules: list[Rule] = RULES, sample_docs: int = SAMPLE_DOCS) -> list[Rule]:
    """Rules by rejections per second of cost, best first; ties keep their order."""
    rank = {e.name: e.rank for e in estimates(texts, rules, sample_docs)}
    return sorted(rules, key=lambda rule: -rank[rule.name])


def cascade(texts: pa.Array, rules: list[Rule]) -> tuple[np.ndarray, list[Measures]]:
    """Which texts no rule rejects, and the measures of each round of survivors, all texts first."""
    rounds = [Measures(texts)]
    for rule in rules:
        now = rounds[-1]
        if not now.n:
            break
        bad = rule.rejects(now)
        if bad.any():
            rounds.append(now.survivors(~bad))
    kept = np.zeros(len(texts), bool)
    kept[rounds[-1].rows] = True
    return kept, rounds


def complete(texts: pa.Array, rounds: list[Measures], name: str) -> np.ndarray:
    """A measure of all texts: as the cascade took it, and now of the texts that had left before."""
    out, known = np.zeros(len(texts), np.int64), np.zeros(len(texts), bool)
    for m in rounds:
        if name in m._kept:
            out[m.rows], known[m.rows] = m[name], True
            break
    if not known.all():
        rest = rounds[0].survivors(~known)
        out[rest.rows] = rest[name]
    return out


def _slices(batches: Iterator[pa.RecordBatch], column: int, rules: list[Rule] | None) -> Iterator[tuple[pa.RecordBatch, list[Rule]]]:
    """Slices of a task with the order of rules, which its first slice decides."""
    for part in corpus.slices(batches):
        if rules is None:
            rules = ordered(part.column(column))
        yield part, rules


def accepted(docs: DataFrame, rules: list[Rule] | None = None) -> DataFrame:
    """The documents that pass the cascade, with all their columns; `rules` fixes their order."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, order in _slices(batches, at, rules):
            keep, _ = cascade(part.column(at), order)
            if keep.any():
                yield part.filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)


def report(docs: DataFrame, rules: list[Rule] | None = None) -> DataFrame:
    """One row per document: the base measures, whether the two base rules fail, and the cascade's verdict."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, order in _slices(batches, 1, rules):
            texts = part.column(1)
            keep, rounds = cascade(texts, order)
            m = {x: complete(texts, rounds, x) for x in BASE}
            failed = _REJECTS["too_short"](m) | _REJECTS["repeated_passages"](m)
            columns = [part.column(0), *(pa.array(m[x], pa.int64()) for x in BASE), pa.array(failed), pa.array(keep & ~failed)]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", *BASE, "base_failed", "kept"])

    schema = "doc_id long, " + ", ".join(f"{x} long" for x in BASE) + ", base_failed boolean, kept boolean"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)
