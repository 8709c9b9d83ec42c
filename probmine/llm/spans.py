"""Spans found in texts: base digests and joined forms."""

from __future__ import annotations

import hashlib
from bisect import bisect_right
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: kind, start and end in code points, end exclusive
Span = tuple[str, int, int]


class Cover:
    """The stretches that spans cover together, for lookups by halving."""

    def __init__(self, spans: list[Span]):
        self._starts: list[int] = []
        self._ends: list[int] = []
        for _, a, b in sorted(spans, key=lambda s: s[1]):
            if self._ends and a < self._ends[-1]:
                self._ends[-1] = max(self._ends[-1], b)
            else:
                self._starts.append(a)
                self._ends.append(b)

    def holds(self, start: int, end: int) -> bool:
        """One stretch has all of it."""
        i = bisect_right(self._starts, start) - 1
        return i >= 0 and end <= self._ends[i]

    def meets(self, start: int, end: int) -> bool:
        """Some stretch has a part of it."""
        i = bisect_right(self._starts, end - 1) - 1
        return i >= 0 and self._ends[i] > start


def joined(spans: list[Span], kinds: list[str]) -> str:
    """kind:start:end by start, then kind as listed, comma-joined."""
    rank = {kind: i for i, kind in enumerate(kinds)}
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (s[1], rank[s[0]], s[2])))


def span_report(docs: DataFrame, find: Callable[[str], tuple[list[Span], list[Span]]], base_kinds: list[str], kinds: list[str]) -> DataFrame:
    """doc_id, n_<kind> of each base kind, base_sha256 and spans; `find` gives base and added spans of a text."""
    names = [f"n_{k}" for k in base_kinds]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts: list[list[int]] = [[] for _ in base_kinds]
            digests, all_spans = [], []
            for text in batch.column(1).to_pylist():
                base, added = find(text) if text else ([], [])
                for n, kind in zip(counts, base_kinds):
                    n.append(sum(s[0] == kind for s in base))
                digests.append(hashlib.sha256(joined(base, base_kinds).encode()).hexdigest())
                all_spans.append(joined(base + added, kinds))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(n, pa.int64()) for n in counts), pa.array(digests, pa.string()), pa.array(all_spans, pa.string())], names=["doc_id", *names, "base_sha256", "spans"])

    schema = "doc_id long, " + ", ".join(f"{n} long" for n in names) + ", base_sha256 string, spans string"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


def masked(docs: DataFrame, find: Callable[[str], tuple[list[Span], list[Span]]], mask: Callable[[str], str]) -> DataFrame:
    """The documents with every span replaced by mask(kind); overlapping spans are one, under the first kind. Null stays null."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(at).to_pylist()
            changed = False
            for i, text in enumerate(texts):
                base, added = find(text) if text else ([], [])
                if not base and not added:
                    continue
                changed = True
                out, done = [], 0
                for kind, a, b in sorted(base + added, key=lambda s: (s[1], -s[2])):
                    if a >= done:
                        out += [text[done:a], mask(kind)]
                    done = max(done, b)
                texts[i] = "".join([*out, text[done:]])
            if changed:
                batch = batch.set_column(at, batch.schema.field(at), pa.array(texts, batch.schema.field(at).type))
            yield batch

    return docs.mapInArrow(run, docs.schema)
