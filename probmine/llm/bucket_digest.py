"""Locality-sensitive document digests from hashed byte triplets.

A window of five bytes slides over the UTF-8 text and gives six triplets; each is hashed into one of
256 buckets. The digest has a length code and, for each bucket, its quartile among the text's bucket
counts: 130 hex digits. Two digests compare by a bounded score: quartile steps
summed over the buckets (three steps count six) plus the difference of the length codes.

Defined results: a null text is the empty text; texts of fewer than five bytes are padded with zero
bytes for the windows; equal texts have equal digests; the likeness of equal digests is 1; a very long text
is counted whole, in stretches; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import corpus

BUCKETS = 256
WINDOW = 5
#: Parts of the descending line of documents; each is one task and one bound on the driver.
MOST_PARTS = 1 << 14
#: Offsets in the window of the six triplets; the first byte is in each.
TRIPLETS = ((0, 1, 2), (0, 1, 3), (0, 2, 3), (0, 1, 4), (0, 2, 4), (0, 3, 4))
#: Score of a bucket by how many quartiles apart the two texts have it.
_STEP = np.array([0, 1, 2, 6], np.int64)

_rng = np.random.Generator(np.random.PCG64(7))
#: One table for each place in the window; a triplet's bucket is the exclusive or of its three bytes' entries.
_TABLES = [_rng.permutation(BUCKETS).astype(np.uint8).tobytes() for _ in range(WINDOW)]
_PIECE = 1 << 16


def bucket_counts(raw: bytes) -> np.ndarray:
    raw = raw if len(raw) >= WINDOW else raw.ljust(WINDOW, b"\0")
    n = len(raw) - WINDOW + 1
    counts = np.zeros(BUCKETS, np.int64)
    for low in range(0, n, _PIECE):
        m = min(n - low, _PIECE)
        e = [np.frombuffer(raw[low + k : low + k + m].translate(t), np.uint8) for k, t in enumerate(_TABLES)]
        counts += np.bincount(np.concatenate([e[a] ^ e[b] ^ e[c] for a, b, c in TRIPLETS]), minlength=BUCKETS)
    return counts


def length_code(n: int) -> int:
    """Logarithmic code of a byte length, 0 to 255."""
    return min(255, round(8 * math.log2(n + 1)))


def digest(text: str) -> str:
    raw = text.encode()
    counts = bucket_counts(raw)
    levels = np.sort(counts)[[BUCKETS // 4 - 1, BUCKETS // 2 - 1, 3 * BUCKETS // 4 - 1]]
    quartiles = np.searchsorted(levels, counts, side="left").astype(np.uint8)
    packed = quartiles[0::4] << 6 | quartiles[1::4] << 4 | quartiles[2::4] << 2 | quartiles[3::4]
    return f"{length_code(len(raw)):02x}{packed.tobytes().hex()}"


def _unpacked(value: str) -> np.ndarray:
    body = np.frombuffer(bytes.fromhex(value[2:]), np.uint8)
    return np.stack([body >> 6, body >> 4 & 3, body >> 2 & 3, body & 3], axis=1).ravel().astype(np.int64)


def distance(a: str, b: str) -> int:
    """Bounded difference score of two digests."""
    steps = _STEP[np.abs(_unpacked(a) - _unpacked(b))].sum()
    return int(steps) + min(32, max(0, abs(int(a[:2], 16) - int(b[:2], 16)) - 1))


def likeness(a: str, b: str) -> float:
    """1 for equal digests, falling to 0 with the score."""
    return 1.0 if a == b else max(0.0, 1.0 - distance(a, b) / (2.0 * BUCKETS))


def edited(text: str, following: str) -> str:
    """The text with its last third replaced by as many code points (or all) of another's start."""
    n = len(text) // 3
    return text[: len(text) - n] + following[:n]


def in_order(docs: DataFrame, rows_per_part: int = 4000) -> DataFrame:
    """part, place, copied and the document columns: descending ids dealt to parts of contiguous ranges.

    The first row of the next part is also in each part, marked as copied, so that every row finds its
    successor in its own part; the last part has the very first row. Only the parts' bounds are known
    to the driver, MOST_PARTS of them; with more rows parts grow, and are sorted outside memory. Texts move once.
    """
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    n, low, high = ids.agg(F.count(F.lit(1)), F.min("doc_id"), F.max("doc_id")).first()
    parts = max(1, min(n // rows_per_part, MOST_PARTS))
    cuts = sorted(set(int(q) for q in ids.approxQuantile("doc_id", [k / parts for k in range(1, parts)], 0.1 / parts))) if parts > 1 and low is not None else []
    cuts = sorted(c for c in cuts if low <= c < high) if cuts else []
    # part p has the ids in (cuts[-p - 1], cuts[-p]]; nulls come last. The cut is found by its row of a square table, then in the row
    part_of = F.lit(len(cuts))
    if cuts:
        side = math.isqrt(len(cuts)) + 1
        table = [cuts[k : k + side] for k in range(0, len(cuts), side)]
        below = lambda values: F.aggregate(values, F.lit(0), lambda s, c: s + (c < F.col("doc_id")).cast("int"))
        longs = lambda values: F.array(*(F.lit(v).cast("long") for v in values))
        row = below(longs([r[-1] for r in table]))
        rest = F.coalesce(below(F.get(F.array(*map(longs, table)), row)), F.lit(0))
        part_of = F.when(F.col("doc_id").isNull(), F.lit(len(cuts))).otherwise(F.lit(len(cuts)) - F.least(row * side + rest, F.lit(len(cuts))))
    placed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    tops = ids.withColumn("part", part_of.cast("int")).groupBy("part").agg(F.max("doc_id").alias("top")).orderBy("part").collect()
    before = {t.part: tops[i - 1].part for i, t in enumerate(tops)}
    firsts = {t.part: t.top for t in tops}
    placed = placed.withColumn("part", part_of.cast("int"))
    if not tops:
        return placed.withColumn("copied", F.lit(False))
    by_part = range(len(cuts) + 1)
    first = F.get(F.array(*(F.lit(firsts.get(p)).cast("long") for p in by_part)), F.col("part"))
    previous = F.get(F.array(*(F.lit(before.get(p)).cast("int") for p in by_part)), F.col("part"))
    here = F.struct(F.col("part").alias("part"), F.lit(False).alias("copied"))
    there = F.struct(previous.alias("part"), F.lit(True).alias("copied"))
    at = F.when(F.col("doc_id").eqNullSafe(first), F.array(here, there)).otherwise(F.array(here))
    spread = placed.withColumn("at", F.explode(at)).select("at.part", "at.copied", "doc_id", "text")
    return spread.repartitionById(len(cuts) + 1, F.col("part")).sortWithinPartitions("part", "copied", F.desc_nulls_last("doc_id"), "text")


def report(docs: DataFrame) -> DataFrame:
    """Digest of each text and of its edited form, and their likeness; ties of doc_id are in text order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting = None  # part, doc_id, text, digest of the row whose successor comes next
        out: list[tuple] = []

        def row(held, text, mark):
            changed = edited(held[2], text)
            other = held[3] if changed == held[2] else digest(changed)
            out.append((held[1], len(held[2]), hashlib.sha256(changed.encode()).hexdigest(), held[3], other, likeness(held[3], other), likeness(held[3], mark)))

        for batch in batches:
            for part, copied, doc_id, text in zip(*(batch.column(i).to_pylist() for i in range(4))):
                if waiting and waiting[0] != part:
                    raise RuntimeError(f"part {waiting[0]} has no successor row")
                if copied and not waiting:
                    continue  # more rows with the id of the next part's first
                mark = digest(text)
                if waiting:
                    row(waiting, text, mark)
                waiting = None if copied else (part, doc_id, text, mark)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], names=names)
                out.clear()

    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
    schema = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return in_order(docs).select("part", "copied", "doc_id", "text").mapInArrow(run, schema)
