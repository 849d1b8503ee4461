"""Candidate sets in a tree of dictionaries: counts which of them a basket holds without listing all its combinations."""

from __future__ import annotations

from collections.abc import Collection, Iterable, Iterator
from itertools import combinations


def next_candidates(known: Collection[tuple], k: int) -> list[tuple]:
    """k-sets all of whose (k-1)-subsets are known: sets that agree in all but the last item are joined, and each further subset is looked up."""
    known = set(known)
    heads: dict[tuple, list] = {}
    for s in sorted(known):
        heads.setdefault(s[:-1], []).append(s[-1])
    joined = ((*h, a, b) for h, tails in heads.items() for a, b in combinations(tails, 2))
    return [s for s in joined if all(s[:j] + s[j + 1 :] in known for j in range(k - 2))]


class HashTree:
    """Sets of any lengths, each sorted; nodes are dictionaries by item, None holds the index of a set that ends there."""

    def __init__(self, sets: Iterable[tuple]):
        self.sets = [tuple(s) for s in sets]
        self.hits = [0] * len(self.sets)
        self.root: dict = {}
        for n, s in enumerate(self.sets):
            node = self.root
            for item in s:
                node = node.setdefault(item, {})
            node[None] = n

    def matches(self, items: list) -> Iterator[int]:
        """Indexes of the sets inside a sorted basket without repeats."""
        stack = [(self.root, 0)]
        while stack:
            node, start = stack.pop()
            if (n := node.get(None)) is not None:
                yield n
            if len(node) - (None in node) < len(items) - start and len(node) > 1:  # the smaller side is walked
                place = {x: i for i, x in enumerate(items[start:], start)}
                stack += [(child, place[x] + 1) for x, child in node.items() if x is not None and x in place]
            else:
                stack += [(node[x], i + 1) for i, x in enumerate(items[start:], start) if x in node]

    def add(self, items: list, weight: int = 1) -> None:
        for n in self.matches(items):
            self.hits[n] += weight

    def counts(self) -> dict[tuple, int]:
        return {s: n for s, n in zip(self.sets, self.hits, strict=True) if n}
