"""A path-compressed prefix tree of globally ordered sets, searched by many sets at once.

Sets are sorted arrays of numbers; sets with a common beginning share the nodes of that beginning.
``links`` lets a chunk of queries walk the tree together, depth first: what a node's numbers add to the
overlaps is counted once for all sets below it, and a query leaves a subtree as soon as

* the sizes below rule the threshold out,
* its overlap so far and what is left, of the subtree's longest way or of itself, can't reach the overlap needed,
* everything below is in its own component already.

A node's overlaps are made when it is visited, for the queries still there, so the memory of a search is
that of the tree (two nodes a set at most) and of one way down, whatever the number of branches.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import numpy as np

NUM, DEN = 80, 100  # the threshold as a fraction


class Node:
    """``run``: the numbers that all sets below share after those of the parent; ``end``: how many lead here."""

    __slots__ = ("below", "component", "end", "large", "members", "run", "small")

    def __init__(self, run: np.ndarray, end: int, small: int, large: int, component: int, members: list[int]):
        self.run, self.end, self.small, self.large, self.component, self.members = run, end, small, large, component, members
        self.below: list[Node] = []


def shared(a: np.ndarray, b: np.ndarray, start: int) -> int:
    """Length of the common beginning of two arrays that agree up to ``start``."""
    n = min(len(a), len(b))
    differs = np.flatnonzero(a[start:n] != b[start:n])
    return start + int(differs[0]) if len(differs) else n


def build(sets: list[np.ndarray], component: list[int]) -> Node | None:
    """The tree of ``sets``; a node's component is that of all below, or -1 if they differ."""
    if not sets:
        return None
    order = sorted(range(len(sets)), key=lambda k: sets[k].tolist())

    def node(group: list[int], start: int) -> tuple[Node, list[int]]:
        end = shared(sets[group[0]], sets[group[-1]], start)  # sorted: the first and the last differ first
        sizes = [len(sets[k]) for k in group]
        kinds = {component[k] for k in group}
        here = [k for k in group if len(sets[k]) == end]
        one = kinds.pop() if len(kinds) == 1 else -1
        return Node(sets[group[0]][start:end], end, min(sizes), max(sizes), one, here), group[len(here) :]

    root, rest = node(order, 0)
    stack = [(root, rest)]
    while stack:
        at, group = stack.pop()
        for _, some in groupby(group, key=lambda k: int(sets[k][at.end])):
            child, deeper = node(list(some), at.end)
            at.below.append(child)
            if deeper:
                stack.append((child, deeper))
    return root


class Queries:
    """A chunk of sets that walk a tree together."""

    def __init__(self, sets: list[np.ndarray], component: list[int], width: int):
        self.size = np.array([len(s) for s in sets], np.int64)
        self.component = np.array(component, np.int64)
        self.width = width  # numbers are below this
        self.base = np.arange(len(sets)) * width
        self.flat = np.concatenate([s + b for s, b in zip(sets, self.base, strict=True)]) if sets else np.zeros(0, np.int64)
        self.first = np.concatenate([[0], np.cumsum(self.size)])
        held = np.concatenate(sets) if sets else np.zeros(0, np.int64)
        order = np.argsort(held, kind="stable")
        self.holder = np.repeat(np.arange(len(sets)), self.size)[order]
        self.at = np.searchsorted(held[order], np.arange(width + 1))

    def overlap(self, run: np.ndarray, who: np.ndarray) -> np.ndarray:
        """How many numbers of ``run`` each query of ``who`` holds."""
        lo, n = self.at[run], self.at[run + 1] - self.at[run]
        total = int(n.sum())
        if not total:
            return np.zeros(len(who), np.int64)
        if len(who) * len(run) <= total:  # few queries: look their numbers up
            want = (self.base[who][:, None] + run[None, :]).ravel()
            place = np.minimum(np.searchsorted(self.flat, want), len(self.flat) - 1)
            return (self.flat[place] == want).reshape(len(who), len(run)).sum(1)
        where = np.repeat(lo - np.cumsum(n) + n, n) + np.arange(total)
        return np.bincount(self.holder[where], minlength=len(self.size))[who]

    def left(self, last: int, who: np.ndarray) -> np.ndarray:
        """How many numbers above ``last`` each query of ``who`` holds."""
        return self.first[who + 1] - np.searchsorted(self.flat, self.base[who] + last, "right")


def links(root: Node | None, q: Queries) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(member, queries, overlaps) of sets at the threshold that aren't known to be in one component."""
    if root is None or not len(q.size):
        return
    everyone = np.arange(len(q.size))
    stack = [(root, everyone, np.zeros(len(everyone), np.int64))]
    while stack:
        at, who, common = stack.pop()
        size = q.size[who]
        low = np.maximum(size, at.small)  # at the threshold the sizes are near each other
        need = np.maximum(-(-NUM * (size + at.small) // (NUM + DEN)), -(-NUM * low // DEN))
        ok = (size * DEN >= at.small * NUM) & (size * NUM <= at.large * DEN) & (common + at.large - at.end + len(at.run) >= need)
        if at.component != -1:
            ok &= q.component[who] != at.component
        who, common, need = who[ok], common[ok], need[ok]
        if not len(who):
            continue
        if len(at.run):
            common = common + q.overlap(at.run, who)
            ok = common + np.minimum(at.large - at.end, q.left(int(at.run[-1]), who)) >= need
            who, common = who[ok], common[ok]
            if not len(who):
                continue
        for m in at.members:
            hit = DEN * common >= NUM * (q.size[who] + at.end - common)
            if hit.any():
                yield m, who[hit], common[hit]
        stack.extend((child, who, common) for child in at.below)


def ranked(*groups: list[np.ndarray]) -> tuple[list[list[np.ndarray]], int]:
    """The sets of all ``groups`` with their numbers replaced by ranks in the common order, and how many there are."""
    sets = [s for g in groups for s in g]
    if not sets:
        return [[] for _ in groups], 0
    names, flat = np.unique(np.concatenate(sets), return_inverse=True)
    cut = np.split(flat.astype(np.int64), np.cumsum([len(s) for s in sets])[:-1])
    out, at = [], 0
    for g in groups:
        out.append(cut[at : at + len(g)])
        at += len(g)
    return out, len(names)
