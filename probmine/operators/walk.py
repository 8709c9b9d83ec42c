"""Level-wise mining of encoded transactions, whose memory doesn't grow with them.

Candidates of one length, as sorted rank tuples, are walked depth first once for each block of transactions. A block
is a dense table of one column an item, so that a candidate costs one product (or one bitwise and) of columns; each
task hands on one partial sum a candidate. The candidates of a length are sent to every task while there are at most
MOST_CANDIDATES; `mine` returns None beyond that, and the caller takes another engine.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Candidates of one length that are sent to every task.
MOST_CANDIDATES = 200_000
#: Cells of a dense block.
BLOCK_CELLS = 1 << 20

Ranks = tuple[int, ...]


def blocks(batches: Iterable[pa.RecordBatch], columns: np.ndarray, kind) -> Iterator[np.ndarray]:
    """Dense (item, transaction) tables of a column path of (rank, value) structs, for the sorted ranks `columns`; an absent item is 0."""
    rows = max(64, BLOCK_CELLS // max(1, len(columns)))
    for batch in batches:
        for low in range(0, batch.num_rows, rows):
            path = batch.column(0).slice(low, rows)
            flat = path.flatten()
            of = np.repeat(np.arange(len(path)), path.value_lengths().to_numpy(zero_copy_only=False))
            rank, value = (flat.field(k).to_numpy(zero_copy_only=False) for k in (0, 1))
            at = np.minimum(np.searchsorted(columns, rank), max(0, len(columns) - 1))
            known = columns[at] == rank if len(columns) else np.zeros(len(rank), bool)
            table = np.zeros((len(columns), len(path)), kind)
            table[at[known], of[known]] = value[known]
            yield table


def cells_of(paths: DataFrame) -> DataFrame:
    """Encoded paths as (rank, p) cells alone."""
    return paths.select(F.transform("path", lambda c: F.struct(c["rank"].alias("rank"), c["p"].alias("p"))).alias("path"))


def joined(level: list[Ranks]) -> list[Ranks]:
    """Sorted sets one item longer, all of whose subsets of the level's length are in it."""
    known = set(level)
    level = sorted(level)
    out = []
    for n, a in enumerate(level):
        for b in level[n + 1 :]:
            if a[:-1] != b[:-1]:
                break
            wide = (*a, b[-1])
            if all(wide[:i] + wide[i + 1 :] in known for i in range(len(wide) - 2)):
                out.append(wide)
    return out


def _sums(table: np.ndarray, place: dict[int, int], order: list[Ranks], worlds: list[int] | None) -> np.ndarray:
    """A row of sums for each candidate: of products, or for each number of worlds the worlds among the first so many that have it."""
    out = np.zeros((len(order), 1 if worlds is None else len(worlds)))
    low = None if worlds is None else [table.dtype.type((1 << k) - 1) for k in worlds]
    stack: list[tuple[int, np.ndarray]] = []
    for number, wanted in enumerate(order):
        same = 0
        while same < min(len(stack), len(wanted)) and stack[same][0] == wanted[same]:
            same += 1
        del stack[same:]
        for item in wanted[same:]:
            column = table[place[item]]
            if stack:
                column = stack[-1][1] * column if worlds is None else stack[-1][1] & column
            stack.append((item, column))
        if worlds is None:
            out[number, 0] = stack[-1][1].sum()
        else:
            out[number] = [np.bitwise_count(stack[-1][1] & m).sum(dtype=np.int64) for m in low]
    return out


def supports(paths: DataFrame, order: list[Ranks], worlds: list[int] | None = None) -> np.ndarray:
    """The candidates' sums over all transactions; paths has one column path of (rank, value)."""
    columns = sorted({r for c in order for r in c})
    shared = paths.sparkSession.sparkContext.broadcast((order, columns))
    kind = np.float64 if worlds is None else np.uint8 if max(worlds) <= 8 else np.uint64

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, columns = shared.value
        place = {r: n for n, r in enumerate(columns)}
        sums = None
        for table in blocks(batches, np.array(columns, np.int64), kind):
            part = _sums(table, place, order, worlds)
            sums = part if sums is None else sums + part
        if sums is not None:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(order)), pa.int32()), pa.array(list(sums), pa.list_(pa.float64()))], names=["candidate", "part"])

    each = paths.mapInArrow(run, "candidate int, part array<double>").select("candidate", F.posexplode("part").alias("at", "part"))
    out = np.zeros((len(order), 1 if worlds is None else len(worlds)))
    for r in each.groupBy("candidate", "at").agg(F.sum("part").alias("s")).toLocalIterator():
        out[r.candidate, r["at"]] = r.s
    return out


def mine(paths: DataFrame, ranks: list[int], floors: list[float], worlds: list[int] | None = None, max_len: int = 0) -> list[tuple[Ranks, np.ndarray]] | None:
    """Sets of two or more ranks with sums that reach at least one of `floors`, or None if a length has too many candidates."""
    level, found = [(r,) for r in ranks], []
    while level and (not max_len or len(level[0]) < max_len):
        if len(level[0]) == 1 and len(level) * (len(level) - 1) // 2 > MOST_CANDIDATES:
            return None
        order = sorted(joined(level))
        if len(order) > MOST_CANDIDATES:
            return None
        if not order:
            break
        sums = supports(paths, order, worlds)
        good = np.flatnonzero((sums >= np.array(floors)).any(axis=1))
        found += [(order[i], sums[i]) for i in good]
        level = [order[i] for i in good]
    return found
