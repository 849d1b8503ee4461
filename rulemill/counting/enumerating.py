"""Counting by combinations of gathered baskets: joined, tallied inside a function, filtered inside a function, or from stored baskets."""

from __future__ import annotations

from collections import Counter as Bag
from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.counting.base import Counter, Prepared, tally
from rulemill.functions.primitives import k_subset_rows
from rulemill.kernels.hash_tree import HashTree
from rulemill.model import cols


def _packed(k: int) -> str:
    return ", ".join(f"{c} int" for c in cols(k)) + ", cnt bigint"


def _batch(k: int, sets: list[tuple], counts: list[int]) -> pa.RecordBatch:
    arrays = [pa.array([s[j] for s in sets], pa.int32()) for j in range(k)]
    return pa.RecordBatch.from_arrays([*arrays, pa.array(counts, pa.int64())], [*cols(k), "cnt"])


class EnumerateJoin(Counter):
    """All k-combinations of each basket, joined with the candidates and grouped. In pass 2 the join is skipped: every pair of frequent items is a candidate."""

    name = "enumerate_join"

    def __init__(self, skip_join_in_pass2: bool = True):
        self.pass2_shortcut = skip_join_in_pass2

    def baskets(self, p: Prepared) -> DataFrame:
        return p.horizontal()

    def combos(self, p: Prepared, k: int) -> DataFrame:
        return k_subset_rows(self.baskets(p), "items", k)

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        found = self.combos(p, k)
        return tally(found if candidates is None else found.join(p.small(candidates, n), cols(k)), k)


class StoredBaskets(EnumerateJoin):
    """As enumerate_join, over baskets that are gathered once and stored."""

    name = "stored_baskets"

    def prepare(self, p: Prepared) -> None:
        p.state["stored"] = p.keep(p.horizontal(), "stored-baskets")

    def baskets(self, p: Prepared) -> DataFrame:
        return p.state["stored"]


class EnumerateTally(EnumerateJoin):
    """Counts kept inside the function, in one scan: each task counts pairs in a triangular array and emits what is not zero; sums are added up after it.

    Counts add over disjoint baskets, so this is parallel. If the array would have more than `cells` places, a task keeps sorted pairs with their counts
    instead, and emits them whenever there are `cells` of them. Larger sets use a hash table of the basket's combinations, emitted likewise.
    """

    name = "enumerate_tally"

    def __init__(self, cells: int = 4_000_000):
        super().__init__()
        self.cells = cells

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        m, cells = p.n_items, self.cells
        baskets = self.baskets(p).where(F.size("items") >= k).select("items")
        if k == 2:
            found = baskets.mapInArrow(_triangle_kernel(m) if m * m <= cells else _sparse_kernel(m, cells), _packed(2))
        else:
            found = baskets.mapInArrow(_hash_kernel(k, cells), _packed(k)).join(p.small(candidates, n), cols(k))
        return found.groupBy(*cols(k)).agg(F.sum("cnt").alias("cnt"))


def _pairs_batch(i: np.ndarray, j: np.ndarray, counts: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array((i + 1).astype(np.int32)), pa.array((j + 1).astype(np.int32)), pa.array(counts.astype(np.int64))], [*cols(2), "cnt"])


def _triangle_kernel(m: int):
    """Counts of all pairs of m items (codes from 1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros((m, m), np.int64)
        for batch in batches:
            flat, ends = _lists(batch.column("items"))
            for s, e in ends:
                a = flat[s:e] - 1
                for j, x in enumerate(a[:-1]):
                    table[x, a[j + 1 :]] += 1
        i, j = np.nonzero(table)
        yield _pairs_batch(i, j, table[i, j])

    return run


def _sparse_kernel(m: int, cells: int):
    """The same where m * m is too much: codes of pairs are gathered, sorted and counted, with at most about 2 * cells of them held."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, counts = np.zeros(0, np.int64), np.zeros(0, np.int64)
        fresh: list[np.ndarray] = []
        size = 0

        def merge() -> tuple[np.ndarray, np.ndarray]:
            every = np.concatenate([codes, *fresh])
            weight = np.concatenate([counts, np.ones(size, np.int64)])
            found, place = np.unique(every, return_inverse=True)
            total = np.zeros(len(found), np.int64)
            np.add.at(total, place, weight)
            return found, total

        for batch in batches:
            flat, ends = _lists(batch.column("items"))
            for s, e in ends:
                a = flat[s:e].astype(np.int64) - 1
                for j, x in enumerate(a[:-1]):
                    fresh.append(x * m + a[j + 1 :])
                    size += len(a) - j - 1
                    if size >= cells:
                        codes, counts = merge()
                        fresh, size = [], 0
                        if len(codes) >= cells:
                            yield _pairs_batch(codes // m, codes % m, counts)
                            codes, counts = codes[:0], counts[:0]
        codes, counts = merge()
        yield _pairs_batch(codes // m, codes % m, counts)

    return run


def _lists(column) -> tuple[np.ndarray, list[tuple[int, int]]]:
    offsets = column.offsets.to_numpy()
    return column.values.to_numpy(zero_copy_only=False), list(zip(offsets[:-1], offsets[1:], strict=True))


def _hash_kernel(k: int, cells: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bag: Bag = Bag()
        for batch in batches:
            for items in batch.column("items").to_pylist():
                for s in combinations(items, k):
                    bag[s] += 1
                    if len(bag) >= cells:
                        yield _batch(k, list(bag), list(bag.values()))
                        bag = Bag()
        yield _batch(k, list(bag), list(bag.values()))

    return run


class EnumerateFiltered(EnumerateJoin):
    """The candidates go into the function, so only candidate combinations leave it: a prefix tree, or an approximate set that passes a superset."""

    name = "enumerate_filtered"
    #: Candidates that one function call carries; more are counted in parts.
    PART = 200_000

    def __init__(self, approximate: bool = False):
        super().__init__()
        self.approximate = approximate

    def kernel(self, sets: list[tuple], k: int):
        return _approximate_kernel(sets, k) if self.approximate else _tree_kernel(sets, k)

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        if candidates is None:
            return super().count(p, k, None, n)
        baskets = self.baskets(p).where(F.size("items") >= k).select("items")
        found = in_parts(p, candidates, k, n, self.PART, lambda sets: baskets.mapInArrow(self.kernel(sets, k), _packed(k)))
        if self.approximate:
            found = found.join(p.small(candidates, n), cols(k))
        return found.groupBy(*cols(k)).agg(F.sum("cnt").alias("cnt"))


def in_parts(p: Prepared, candidates: DataFrame, k: int, n: int | None, part: int, scan: Callable[[list[tuple]], DataFrame]) -> DataFrame:
    """Counts of candidates that go to the tasks with a function: scan is called with about `part` of them at a time, and what it counts is
    stored before the next part comes, so the driver and a task never hold more. Each part is a pass over the baskets."""
    n = candidates.count() if n is None else n
    parts, found = -(-n // part) or 1, None
    for j in range(parts):
        mine = candidates if parts == 1 else candidates.where(F.pmod(F.xxhash64(*cols(k)), F.lit(parts)) == j)
        here = scan([tuple(r) for r in mine.select(*cols(k)).collect()])  # about `part` rows
        if parts > 1:
            here = p.keep(here, "counted-part")
        found = here if found is None else found.unionByName(here)
    p.state["scans"] = p.state.get("scans", 0) + parts
    return found


def _tree_kernel(sets: list[tuple], k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = HashTree(sets)
        for batch in batches:
            for items in batch.column("items").to_pylist():
                tree.add(items)
        counts = tree.counts()
        yield _batch(k, list(counts), list(counts.values()))

    return run


def tree_hits(sets: list[tuple]):
    """(n, cnt): how many baskets hold the n-th of sets of any lengths."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree = HashTree(sets)
        for batch in batches:
            for items in batch.column("items").to_pylist():
                tree.add(items)
        hit = [n for n, c in enumerate(tree.hits) if c]
        yield pa.RecordBatch.from_arrays([pa.array(hit, pa.int32()), pa.array([tree.hits[n] for n in hit], pa.int64())], ["n", "cnt"])

    return run


def _approximate_kernel(sets: list[tuple], k: int, bits: int = 1 << 20):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(bits, bool)
        for s in sets:
            seen[hash(s) % bits] = True
        bag: Bag = Bag()
        for batch in batches:
            for items in batch.column("items").to_pylist():
                bag.update(s for s in combinations(items, k) if seen[hash(s) % bits])
        yield _batch(k, list(bag), list(bag.values()))

    return run
