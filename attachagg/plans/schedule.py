"""Putting the phases of a series into few passes.

A phase depends on another if its predicate or arguments read a column the other makes. Phases of one
detail whose dependencies are met share a pass (fusing); independent phases may change places for it.
With one detail the number of passes is the longest chain of dependencies, which is the least possible.
With several details every choice of the first detail is tried, then the one with most ready phases.
"""

from __future__ import annotations

from collections.abc import Hashable, Sequence


def layers(details: Sequence[Hashable], needs: Sequence[set[int]], fuse: bool = True) -> list[list[int]]:
    """Passes as lists of phase numbers; ``needs[i]`` are the phases that phase i reads."""
    n = len(details)
    if not fuse:
        return [[i] for i in range(n)]
    best: list[list[int]] | None = None
    for first in dict.fromkeys(details):
        done: set[int] = set()
        out: list[list[int]] = []
        want: Hashable | None = first
        while len(done) < n:
            ready = [i for i in range(n) if i not in done and needs[i] <= done]
            by = {d: [i for i in ready if details[i] == d] for d in dict.fromkeys(details[i] for i in ready)}
            d = want if want in by else max(by, key=lambda x: len(by[x]))
            out.append(by[d])
            done.update(by[d])
            want = None
            # Stay with this detail while it has ready phases: a later pass of it may come for free.
            if any(details[i] == d and i not in done and needs[i] <= done for i in range(n)):
                want = d
        if best is None or len(out) < len(best):
            best = out
    return best or []


def longest_chain(needs: Sequence[set[int]]) -> int:
    depth: list[int] = []
    for own in needs:
        depth.append(1 + max((depth[j] for j in own), default=0))
    return max(depth, default=0)


def dependencies(reads: Sequence[set[str]], makes: Sequence[set[str]]) -> list[set[int]]:
    """For each phase the earlier ones of which it reads a column."""
    return [{j for j in range(i) if makes[j] & reads[i]} for i in range(len(reads))]
