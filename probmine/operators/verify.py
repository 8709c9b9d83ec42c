"""Exact expected supports of many candidates in one pass over the transactions.

Candidates, as sorted lists of item numbers, are walked depth first, once for each batch of transactions: a prefix
holds the transactions that have all its items and the product of their probabilities, and the next item keeps
those that have it too. So a prefix that candidates share is matched once a batch, and each task hands on one
partial sum a candidate. The list is broadcast while it has at most BROADCAST_CANDIDATES; beyond that
`support.itemset_expsup` joins.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import support

#: Candidates up to which their list is sent to every task.
BROADCAST_CANDIDATES = 100_000
#: Transactions that are matched together.
BATCH = 4096


def walk(order: list[tuple[int, tuple[int, ...]]], items: np.ndarray, tids: np.ndarray, ps: np.ndarray) -> Iterator[tuple[int, float]]:
    """(candidate, partial sum) over some transactions' cells; `order` has the candidates sorted by their items."""
    by_item = np.lexsort((tids, items))
    items, tids, ps = items[by_item], tids[by_item], ps[by_item]
    names, starts = np.unique(items, return_index=True)
    column = {int(i): (tids[a:b], ps[a:b]) for i, a, b in zip(names, starts, [*starts[1:], len(items)])}
    nothing = (tids[:0], ps[:0])
    stack: list[tuple[int, np.ndarray, np.ndarray]] = []
    for number, wanted in order:
        same = 0
        while same < min(len(stack), len(wanted)) and stack[same][0] == wanted[same]:
            same += 1
        del stack[same:]
        for item in wanted[same:]:
            rows, q = column.get(item, nothing)
            if stack:
                _, above, weight = stack[-1]
                at = np.minimum(np.searchsorted(rows, above), max(0, len(rows) - 1))
                hit = rows[at] == above if len(rows) else np.zeros(len(above), bool)
                rows, q = above[hit], weight[hit] * q[at[hit]]
            stack.append((item, rows, q))
        if len(stack[-1][1]):
            yield number, float(stack[-1][2].sum())


def expsup(cells: DataFrame, candidates: DataFrame, most: int = BROADCAST_CANDIDATES) -> DataFrame:
    """items_key, k, expsup of candidates (items_key, items) over cells (tid, item, p); those that no transaction has are left out."""
    known = candidates.select("items_key", "items").distinct().limit(most + 1).collect()
    if len(known) > most:
        return support.itemset_expsup(cells, candidates)
    spark = cells.sparkSession
    names = sorted({i for r in known for i in r["items"]})
    number = {i: n for n, i in enumerate(names)}
    order = sorted(((c, tuple(sorted(number[i] for i in r["items"]))) for c, r in enumerate(known)), key=lambda x: x[1])
    shared = spark.sparkContext.broadcast(order)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, float] = {}
        for batch in batches:
            for low in range(0, batch.num_rows, BATCH):
                path = batch.column(0).slice(low, BATCH)
                flat = path.flatten()
                tids = np.repeat(np.arange(len(path)), path.value_lengths().to_numpy(zero_copy_only=False))
                for c, s in walk(shared.value, flat.field(0).to_numpy(zero_copy_only=False), tids, flat.field(1).to_numpy(zero_copy_only=False)):
                    sums[c] = sums.get(c, 0.0) + s
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array(list(sums.values()), pa.float64())], names=["candidate", "part"])

    lookup = F.broadcast(spark.createDataFrame(list(number.items()), "item string, number int"))
    paths = cells.join(lookup, "item").groupBy("tid").agg(F.collect_list(F.struct("number", "p")).alias("path")).select("path")
    parts = paths.mapInArrow(run, "candidate int, part double").groupBy("candidate").agg(F.sum("part").alias("expsup"))
    keys = spark.createDataFrame([(c, r["items_key"], len(r["items"])) for c, r in enumerate(known)], "candidate int, items_key string, k int")
    return parts.join(F.broadcast(keys), "candidate").select("items_key", "k", "expsup")
