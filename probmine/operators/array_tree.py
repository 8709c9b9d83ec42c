"""The uncertain prefix tree as arrays, and its growth: whole levels of nodes at a time.

A node's code stands for its (rank, p); parents come before their children, and a level's nodes are neighbours.
Same trees and results as `tree`, which walks node by node and counts what it touches.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np


class Codes:
    """Distinct (rank, p) of a task."""

    def __init__(self, ranks: np.ndarray, ps: np.ndarray):
        values, p_code = np.unique(ps, return_inverse=True)
        both = ranks.astype(np.int64) * max(1, len(values)) + p_code
        found, self.of_cells = np.unique(both, return_inverse=True)
        self.rank = (found // max(1, len(values))).astype(np.int64)
        self.p = values[found % max(1, len(values))] if len(values) else np.zeros(0)
        self.n = max(1, len(found))


class ArrayTree:
    """code, parent (-1 above the top) and weight of each node, and where each level starts."""

    def __init__(self, codes: Codes):
        self.codes = codes
        self.code = self.parent = np.zeros(0, np.int64)
        self.weight = np.zeros(0)
        self.levels = [0]

    def __len__(self) -> int:
        return len(self.code)

    def _add_levels(self, levels: Iterable[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> Iterator[np.ndarray]:
        """Add (parent, code, weight) of a level's rows; gives each row's node."""
        codes, parents, weights = [], [], []
        for parent, code, weight in levels:
            keys, which = np.unique((parent + 1) * self.codes.n + code, return_inverse=True)
            codes.append(keys % self.codes.n)
            parents.append(keys // self.codes.n - 1)
            weights.append(np.bincount(which, weight, len(keys)))
            yield which + self.levels[-1]
            self.levels.append(self.levels[-1] + len(keys))
        if codes:
            self.code, self.parent, self.weight = map(np.concatenate, (codes, parents, weights))

    @classmethod
    def of_paths(cls, lengths: np.ndarray, ranks: np.ndarray, ps: np.ndarray, counts: np.ndarray) -> ArrayTree:
        """The tree of paths that lie end to end."""
        codes = Codes(ranks, ps)
        tree = cls(codes)
        starts = np.cumsum(lengths) - lengths
        rows, node = np.arange(len(lengths)), np.full(len(lengths), -1, np.int64)

        def levels():
            for depth in range(int(lengths.max(initial=0))):
                live = rows[lengths > depth]
                yield node[live], codes.of_cells[starts[live] + depth], counts[live]

        for depth, nodes in enumerate(tree._add_levels(levels())):
            node[rows[lengths > depth]] = nodes
        return tree

    def shares(self, x: int) -> np.ndarray:
        """For every node the weight of the x-nodes below it, times their chance: the sweep from x to the top."""
        share = np.zeros(len(self))
        links = np.flatnonzero(self.codes.rank[self.code] == x)
        parent = self.parent[links]
        inner = parent >= 0
        np.add.at(share, parent[inner], (self.weight[links] * self.codes.p[self.code[links]])[inner])
        for low, high in zip(self.levels[-2:0:-1], self.levels[:1:-1]):
            at = low + np.flatnonzero(share[low:high])
            if len(at):
                np.add.at(share, self.parent[at], share[at])
        return share

    def _built(self, nodes: np.ndarray, share: np.ndarray, keep: np.ndarray) -> ArrayTree:
        """The tree of the nodes that `keep` marks (by node), below their nearest kept ancestors; equal siblings merge."""
        above = np.full(len(self) + 1, -1, np.int64)  # nearest kept node, itself included; the last entry is for no node
        depth = np.zeros(len(self) + 1, np.int64)
        cuts = np.searchsorted(nodes, self.levels)
        for low, high in zip(cuts, cuts[1:]):
            at = nodes[low:high]
            up = self.parent[at]
            above[at] = np.where(keep[at], at, above[up])
            depth[at] = depth[up] + keep[at]
        kept = nodes[keep[nodes]]
        order = kept[np.argsort(depth[kept], kind="stable")]
        bounds = np.searchsorted(depth[order], np.arange(1, depth[order[-1]] + 2)) if len(order) else np.zeros(1, np.int64)
        out, new = ArrayTree(self.codes), np.full(len(self) + 1, -1, np.int64)
        parts = [order[a:b] for a, b in zip(bounds, bounds[1:])]

        def levels():
            for at in parts:
                up = self.parent[at]
                yield np.where(up >= 0, new[above[up]], -1), self.code[at], share[at]

        for depth, made in enumerate(out._add_levels(levels())):
            new[parts[depth]] = made
        return out

    def supports(self, share: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ranks and their expected supports, by the nodes' weights or shares."""
        weight = self.weight if share is None else share
        at = np.flatnonzero(weight)
        rank = self.codes.rank[self.code[at]]
        sums = np.bincount(rank, weight[at] * self.codes.p[self.code[at]]) if len(at) else np.zeros(0)
        found = np.unique(rank)
        return found, sums[found]


def conditional(tree: ArrayTree, x: int, floor: float, how: str = "direct", build: bool = True) -> tuple[ArrayTree | None, list[tuple[int, float]]]:
    """The tree of what precedes x with locally frequent items only, and their supports.

    direct: supports from the shares, then only kept nodes are made. projected: a tree of all touched nodes first,
    then a second one without the infrequent. No tree is made where fewer than two items are kept.
    """
    share = tree.shares(x)
    touched = np.flatnonzero(share)
    if how == "projected":
        tree = tree._built(touched, share, np.ones(len(tree) + 1, bool))
        share, touched = tree.weight, np.arange(len(tree))
    elif how != "direct":
        raise ValueError(f"unknown construction {how}")
    ranks, sums = tree.supports(share)
    good = sums >= floor
    local = list(zip(ranks[good].tolist(), sums[good].tolist()))
    if not build or len(local) < 2 and how == "direct":
        return None, local
    keep_rank = np.zeros(int(tree.codes.rank.max(initial=0)) + 1, bool)
    keep_rank[ranks[good]] = True
    keep = np.append(keep_rank[tree.codes.rank[tree.code]] if len(tree) else np.zeros(0, bool), False)
    return tree._built(touched, share, keep), local


def grow(tree: ArrayTree, own: Iterable[int], floor: float, how: str = "direct", max_len: int = 0) -> Iterator[tuple[tuple[int, ...], float]]:
    """(ranks, expected support) of all patterns of two or more items whose last item is one of `own`."""
    work = [(tree, x, ()) for x in sorted(own)]
    while work:
        base, x, suffix = work.pop()
        ranks = (x, *suffix)
        deeper = not max_len or len(ranks) + 1 < max_len
        below, local = conditional(base, x, floor, how, deeper)
        for y, support in local:
            yield (y, *ranks), support
            if deeper and below is not None:
                work.append((below, y, ranks))
