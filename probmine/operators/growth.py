"""Pattern growth over prefix trees."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

from .tree import NodeCounters, PrefixTree, conditional


def grow(tree: PrefixTree, own: Iterable[int], floor: float, how: str = "direct", max_len: int = 0, count: NodeCounters | None = None) -> Iterator[tuple[tuple[int, ...], float]]:
    """(ranks, expected support) of all patterns of two or more items whose last item is one of `own`."""
    count = count if count is not None else NodeCounters()
    work = [(tree, x, ()) for x in sorted(own) if x in tree.header]
    while work:
        base, x, suffix = work.pop()
        below, local = conditional(base, x, floor, how, count)
        ranks = (x, *suffix)
        for y in sorted(local):
            yield (y, *ranks), local[y]
            if not max_len or len(ranks) + 1 < max_len:
                work.append((below, y, ranks))


def build(paths: Iterable[tuple[list[tuple[int, float]], float]]) -> PrefixTree:
    tree = PrefixTree()
    for path, weight in paths:
        tree.insert(path, weight)
    return tree


def mine_serial(paths: Iterable[tuple[list[tuple[int, float]], float]], floor: float, how: str = "direct", max_len: int = 0) -> list[tuple[tuple[int, ...], float]]:
    """The sequential baseline: one tree of all transactions, mined on one machine."""
    tree = build(paths)
    return list(grow(tree, list(tree.header), floor, how, max_len))
