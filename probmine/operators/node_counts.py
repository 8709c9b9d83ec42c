"""Node counts of a whole growth without a tree: sorted rows stream through, so that no task holds a group.

A conditional tree is a set of paths, and its nodes are their distinct prefixes; sorted, a path adds what lies behind
the part that it shares with the one before. So what `tree.conditional` would count follows from the paths of each
frequent suffix's tree, as rows (tree, row) dealt out by tree and first cell and sorted. A row has one entry for each
item that the tree keeps, 0 where the transaction lacks it; rows that agree up to an entry share the node there. The
rows that have an item, cut before it, are what that item's conditional tree is built from.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import walk
from .walk import Ranks

#: Different probabilities up to which an entry is a byte; beyond, it is the probability itself.
BYTE_VALUES = 255
_SUMS = ("up", "down", "whole", "size", "nodes")


def _fresh(rows: np.ndarray, before: np.ndarray | None) -> np.ndarray:
    """The first column at which each row differs from the one before; the width if none does."""
    differs = np.ones((len(rows), rows.shape[1] + 1), bool)
    differs[1:, :-1] = rows[1:] != rows[:-1]
    if before is not None:
        differs[0, :-1] = rows[0] != before
    return differs.argmax(axis=1)


def _new_cells(rows: np.ndarray, fresh: np.ndarray, upto: int) -> int:
    """Nodes that the rows add in their first `upto` columns."""
    return int(((rows[:, :upto] != 0) & (np.arange(upto) >= fresh[:, None])).sum())


class TreeCount:
    """Counts of one tree over its sorted rows, block by block. deepest: for each column's item the number of columns
    that the direct construction looks at; None where the items' conditional trees aren't made."""

    def __init__(self, width: int, deepest: list[int] | None):
        self.deepest, self.size = deepest, 0
        self.last: list[np.ndarray | None] = [None] * (width + 1)
        self.up, self.down, self.whole, self.links = (np.zeros(width, np.int64) for _ in range(4))

    def add(self, rows: np.ndarray) -> None:
        self.size += _new_cells(rows, _fresh(rows, self.last[-1]), rows.shape[1])
        self.last[-1] = rows[-1].copy()
        for y in range(rows.shape[1]) if self.deepest is not None else ():
            own = rows[rows[:, y] != 0, : y + 1]
            if not len(own):
                continue
            fresh = _fresh(own, self.last[y])
            self.links[y] += int((fresh <= y).sum())  # one for each different path
            self.up[y] += int((own[fresh <= y, :y] != 0).sum())
            self.whole[y] += _new_cells(own, fresh, y)
            self.down[y] += _new_cells(own, fresh, self.deepest[y])
            self.last[y] = own[-1].copy()


def _packed(number: int, rows: np.ndarray) -> Iterator[pa.RecordBatch]:
    """tree, head (the first cell), row of a block's different rows that have a cell."""
    rows = rows[(rows != 0).any(axis=1)]
    if not len(rows):
        return
    kind, count = rows.dtype, rows.shape[1]
    width = count * kind.itemsize
    wide = np.zeros((len(rows), max(8, width)), np.uint8)
    wide[:, :width] = np.ascontiguousarray(rows).view(np.uint8).reshape(len(rows), width)
    wide = np.unique(wide.view(np.uint64 if width <= 8 else np.dtype((np.void, width))).ravel())
    data = np.ascontiguousarray(wide.view(np.uint8).reshape(len(wide), -1)[:, :width])
    rows = data.view(kind).reshape(len(data), count)
    first = (rows != 0).argmax(axis=1)
    cell = np.ascontiguousarray(rows[np.arange(len(rows)), first]).view(np.uint8).reshape(len(rows), -1)
    head = first.astype(np.int64) * 65_521 + (cell * np.arange(1, cell.shape[1] + 1)).sum(axis=1)
    offsets = np.arange(len(data) + 1, dtype=np.int64) * width
    row = pa.Array.from_buffers(pa.binary(), len(data), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(data)])
    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(data), number, np.int32)), pa.array(head), row], names=["tree", "head", "row"])


def _trees(patterns: list[Ranks]) -> list[tuple[Ranks, list[int]]]:
    """The suffixes that have longer patterns, each with the items that its tree keeps, so that one follows those that it extends."""
    keep: dict[Ranks, list[int]] = {}
    for p in patterns:
        keep.setdefault(p[1:], []).append(p[0])
    return sorted(((s, sorted(items)) for s, items in keep.items()), key=lambda t: t[0][::-1])


def counted(paths: DataFrame, patterns: list[Ranks], groups: dict[int, list[int]], max_len: int = 0) -> DataFrame:
    """task_id, up, down, whole, size, nodes and made for each group of last items.

    up, down: nodes that the direct construction visits; whole: nodes of the projections; size: nodes kept; nodes: of
    the group's own tree; made: conditional trees. patterns: all frequent ones as rank tuples, single items included.
    """
    spark = paths.sparkSession
    task_of = {r: g for g, own in groups.items() for r in own}
    trees = _trees(patterns)
    keep = dict(trees)
    ranks = sorted(task_of)
    bare = walk.cells_of(paths)
    values = [r.p for r in bare.select(F.explode("path.p").alias("p")).distinct().limit(BYTE_VALUES + 1).collect()]
    values = sorted(values) if len(values) <= BYTE_VALUES else None
    # number: a tree's items, the columns looked at for each, the task of the suffix
    plans = []
    for suffix, items in trees:
        deepest = [int(np.searchsorted(items, max(keep.get((y, *suffix), [-1])), side="right")) for y in items]
        plans.append((len(items), None if max_len and len(suffix) + 1 >= max_len else deepest, [task_of[suffix[-1] if suffix else y] for y in items], bool(suffix)))
    # the tree of a group of one item is what its projection and its links are
    several = {g: sorted(own) for g, own in groups.items() if len(own) > 1}
    plans += [(sum(r <= own[-1] for r in ranks), None, [g], False) for g, own in several.items()]
    shared = spark.sparkContext.broadcast((trees, list(several.values()), ranks, values, plans))
    alone = {g for g in groups if g not in several}
    kind = np.float64 if values is None else np.uint8

    def rows_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trees, groups, ranks, values, _ = shared.value
        place = {r: n for n, r in enumerate(ranks)}
        wanted = [(number, suffix, [place[r] for r in items]) for number, (suffix, items) in enumerate(trees)]
        for table in walk.blocks(batches, np.array(ranks, np.int64), np.float64):
            if values is not None:
                table = np.where(table > 0, np.searchsorted(values, table) + 1, 0).astype(kind)
            stack: list[tuple[Ranks, np.ndarray]] = []
            for number, suffix, columns in wanted:
                while stack and stack[-1][0] != suffix[1:]:
                    stack.pop()
                if not suffix:
                    at = np.arange(table.shape[1])
                else:
                    at = stack[-1][1]
                    at = at[table[place[suffix[0]], at] != 0]
                stack.append((suffix, at))
                yield from _packed(number, table[np.array(columns)][:, at].T)
            for number, own in enumerate(groups, len(trees)):
                upto = place[own[-1]] + 1
                mine = np.zeros((upto, table.shape[1]), bool)
                mine[[place[r] for r in own]] = table[[place[r] for r in own]] != 0
                cut = np.where(mine.any(axis=0), upto - mine[::-1].argmax(axis=0), 0)
                yield from _packed(number, np.where(np.arange(upto)[:, None] < cut, table[:upto], kind(0)).T)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        plans, (trees, *_) = shared.value[-1], shared.value
        sums: dict[int, np.ndarray] = {}
        number, state = None, None

        def close() -> None:
            _, deepest, tasks, suffixed = plans[number]
            for y in range(len(tasks)) if deepest is not None else ():
                nodes = 0 if suffixed or tasks[y] not in alone else state.whole[y] + state.links[y]
                sums[tasks[y]] = sums.get(tasks[y], 0) + np.array([state.up[y], state.down[y], state.whole[y], 0, nodes])
            if suffixed or number >= len(trees):
                sums[tasks[0]] = sums.get(tasks[0], 0) + np.array([0, 0, 0, *((state.size, 0) if suffixed else (0, state.size))])

        for batch in batches:
            tree = batch.column(0).to_numpy()
            row = batch.column(1).cast(pa.binary())
            data = np.frombuffer(row.buffers()[2], np.uint8)
            offsets = np.frombuffer(row.buffers()[1], np.int32)[row.offset :]
            cuts = [0, *(np.flatnonzero(np.diff(tree)) + 1).tolist(), len(tree)]
            for a, b in zip(cuts, cuts[1:]):
                if a == b:
                    continue
                if tree[a] != number:
                    if number is not None:
                        close()
                    number = int(tree[a])
                    state = TreeCount(plans[number][0], plans[number][1])
                state.add(data[offsets[a] : offsets[b]].view(kind).reshape(b - a, -1))
        if number is not None:
            close()
        yield pa.RecordBatch.from_pylist([{"task_id": t, **dict(zip(_SUMS, map(int, s)))} for t, s in sums.items()], schema=pa.schema([("task_id", pa.int32()), *((c, pa.int64()) for c in _SUMS)]))

    rows = bare.mapInArrow(rows_of, "tree int, head long, row binary")
    parts = rows.repartition("tree", "head").drop("head").sortWithinPartitions("tree", "row").mapInArrow(count, "task_id int, up long, down long, whole long, size long, nodes long")
    made: dict[int, int] = dict.fromkeys(groups, 0)
    for p in patterns:
        if not max_len or len(p) < max_len:
            made[task_of[p[-1]]] += 1
    every = F.broadcast(spark.createDataFrame(list(made.items()), "task_id int, made long"))
    return parts.groupBy("task_id").agg(*(F.sum(c).alias(c) for c in _SUMS)).join(every, "task_id")


def of_engine(counts: DataFrame, how: str) -> DataFrame:
    """group_id, up, down, allocated, freed, nodes as the node by node kernel counts them; of a projection the root counts, too."""
    c = F.col
    if how == "direct":
        down, allocated, freed = c("down"), c("size"), F.lit(0).cast("long")
    else:
        down, allocated, freed = c("whole"), c("whole") + c("made"), c("whole") + c("made") - c("size")
    return counts.select(c("task_id").alias("group_id"), "up", down.alias("down"), allocated.alias("allocated"), freed.alias("freed"), "nodes")
