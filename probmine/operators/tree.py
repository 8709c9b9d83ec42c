"""Uncertain prefix trees in parallel lists, and two ways to a conditional tree.

A node is (rank, p) with a weight: the summed weight of the paths through it. Ranks grow from the root
down. Nodes that differ only in what lies below them merge, since expected support is linear in the weights.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass


@dataclass
class NodeCounters:
    """Nodes visited on the way up and down, allocated and freed."""

    up: int = 0
    down: int = 0
    allocated: int = 0
    freed: int = 0

    def add(self, other: NodeCounters) -> None:
        self.up += other.up
        self.down += other.down
        self.allocated += other.allocated
        self.freed += other.freed


class PrefixTree:
    """Node 0 is the root."""

    def __init__(self):
        self.parent = [-1]
        self.rank = [-1]
        self.p = [1.0]
        self.weight = [0.0]
        self.children: list[dict] = [{}]
        self.header: dict[int, list[int]] = {}

    def __len__(self) -> int:
        """Item nodes."""
        return len(self.parent) - 1

    def child(self, node: int, rank: int, p: float, weight: float) -> int:
        """The child with this item and probability, made if need be, heavier by weight."""
        key = (rank, p)
        found = self.children[node].get(key)
        if found is None:
            found = len(self.parent)
            self.parent.append(node)
            self.rank.append(rank)
            self.p.append(p)
            self.weight.append(weight)
            self.children.append({})
            self.children[node][key] = found
            self.header.setdefault(rank, []).append(found)
        else:
            self.weight[found] += weight
        return found

    def insert(self, path: Iterable[tuple[int, float]], weight: float = 1.0) -> None:
        node = 0
        for rank, p in path:
            node = self.child(node, rank, p, weight)

    def supports(self) -> dict[int, float]:
        """Expected support of each item in the tree."""
        return {r: sum(self.weight[n] * self.p[n] for n in nodes) for r, nodes in self.header.items()}

    def prefix(self, node: int) -> list[tuple[int, float]]:
        """Items above a node, from the top."""
        found = []
        node = self.parent[node]
        while node:
            found.append((self.rank[node], self.p[node]))
            node = self.parent[node]
        return found[::-1]

    def paths(self) -> Iterable[tuple[list[tuple[int, float]], float]]:
        """Distinct paths with the weight that ends at their last node."""
        for node in range(1, len(self.parent)):
            ends = self.weight[node] - sum(self.weight[c] for c in self.children[node].values())
            if ends > 0:
                yield self.prefix(node) + [(self.rank[node], self.p[node])], ends


def merge(a: PrefixTree, b: PrefixTree) -> PrefixTree:
    """a with all paths of b."""
    for path, weight in b.paths():
        a.insert(path, weight)
    return a


def sweep_up(tree: PrefixTree, x: int, count: NodeCounters) -> tuple[dict[int, float], dict[int, float]]:
    """From every x-node to the root: the items' local supports, and each touched node's share of weight."""
    local: dict[int, float] = {}
    share: dict[int, float] = {}
    parent, rank, prob, weight = tree.parent, tree.rank, tree.p, tree.weight
    for link in tree.header.get(x, ()):
        w = weight[link] * prob[link]
        node = parent[link]
        while node:
            count.up += 1
            r = rank[node]
            local[r] = local.get(r, 0.0) + w * prob[node]
            share[node] = share.get(node, 0.0) + w
            node = parent[node]
    return local, share


def local_header(local: dict[int, float], floor: float) -> dict[int, float]:
    return {r: s for r, s in local.items() if s >= floor}


def sweep_down(tree: PrefixTree, share: dict[int, float], keep: dict[int, float], count: NodeCounters) -> PrefixTree:
    """From the root through touched nodes only, no deeper than the deepest item that is kept."""
    out = PrefixTree()
    if not keep:
        return out
    deepest = max(keep)
    stack = [(0, 0)]
    while stack:
        node, above = stack.pop()
        for child in tree.children[node].values():
            w = share.get(child)
            if w is None or tree.rank[child] > deepest:
                continue
            count.down += 1
            at = out.child(above, tree.rank[child], tree.p[child], w) if tree.rank[child] in keep else above
            if tree.rank[child] < deepest:
                stack.append((child, at))
    count.allocated += len(out)
    return out


def conditional(tree: PrefixTree, x: int, floor: float, how: str = "direct", count: NodeCounters | None = None) -> tuple[PrefixTree, dict[int, float]]:
    """The tree of what precedes x, with locally frequent items only, and their local supports.

    direct: two sweeps over the tree, only kept nodes are made. projected: the whole projection first, then
    a second tree without its infrequent nodes; the root counts as a node.
    """
    count = count if count is not None else NodeCounters()
    if how == "direct":
        local, share = sweep_up(tree, x, count)
        keep = local_header(local, floor)
        return sweep_down(tree, share, keep, count), keep
    if how != "projected":
        raise ValueError(f"unknown construction {how}")
    whole = PrefixTree()
    for link in tree.header.get(x, ()):
        path = tree.prefix(link)
        count.up += len(path)
        whole.insert(path, tree.weight[link] * tree.p[link])
    keep = local_header(whole.supports(), floor)
    out = PrefixTree()
    stack = [(0, 0)]
    while stack:
        node, above = stack.pop()
        for child in whole.children[node].values():
            count.down += 1
            at = out.child(above, whole.rank[child], whole.p[child], whole.weight[child]) if whole.rank[child] in keep else above
            stack.append((child, at))
    count.allocated += len(whole) + 1
    count.freed += len(whole) + 1 - len(out)
    return out, keep
