"""Counting with joins and aggregates: four formulations without table functions, and the walk over rows."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import pairwise
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.counting.base import Counter, Prepared, folded_pairs, pairs_by_self_join, tally, weigh
from rulemill.counting.enumerating import in_parts
from rulemill.model import cols


def _matches(p: Prepared, items: DataFrame) -> int:
    """Rows that come of folded baskets by a join on the item with a column i."""
    rows = p.folded_rows().groupBy("i").agg(F.count("*").alias("n"))
    return rows.join(items.groupBy("i").agg(F.count("*").alias("m")), "i").agg(F.sum(F.col("n") * F.col("m"))).first()[0] or 0


class MultiwayJoin(Counter):
    """Candidates joined with one copy of the baskets for each of their items, all copies of one tid. Equal baskets are folded before.

    The candidates come first, so that a basket row is repeated for each candidate that begins with its item, or last, so that all combinations of
    a basket are formed: whichever makes fewer rows, by the exact counts of both.
    """

    name = "multiway_join"

    def __init__(self, pass2: str = "self_join", order: str = "fewer"):
        self.pass2_shortcut, self.order = pass2 == "self_join", order

    def candidates_last(self, p: Prepared, k: int, candidates: DataFrame) -> bool:
        if self.order != "fewer":
            return self.order == "last"
        if "lengths" not in p.state:
            p.state["lengths"] = [tuple(r) for r in p.folded().groupBy(F.size("items").alias("n")).agg(F.count("*").alias("t")).collect()]  # a row for each length
        combinations = max(sum(comb(n, j) * t for n, t in p.state["lengths"]) for j in range(2, k + 1))
        return combinations <= _matches(p, candidates.select(F.col("i1").alias("i")))

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        if candidates is None:
            return folded_pairs(p)
        last, joined = self.candidates_last(p, k, candidates), p.folded_rows("i1", k)
        if not last:
            joined = joined.join(p.small(candidates, n), "i1")
        for before, c in pairwise(cols(k)):
            copy = p.folded_rows(c, k).drop("w")
            joined = joined.join(copy, "tid").where(F.col(before) < F.col(c)) if last else joined.join(copy, ["tid", c])
        return weigh(joined.join(p.small(candidates, n), cols(k)) if last else joined, k)


class ParentPair(Counter):
    """A basket holds a k-set if it holds two of its (k-1)-subsets: pairs (tid, set id) are kept from pass to pass."""

    name = "parent_pair"
    pass2_shortcut = False

    def __init__(self, semi_filter_parents: bool = True):
        self.semi_filter_parents = semi_filter_parents

    def prepare(self, p: Prepared) -> None:
        p.state["held"] = p.rows.select("tid", F.col("i").cast("bigint").alias("oid"))
        p.state["ids"] = None  # of single items the code itself

    def count(self, p: Prepared, k: int, candidates: DataFrame, n: int | None) -> DataFrame:
        numbered = p.keep(candidates.withColumn("oid", F.monotonically_increasing_id()), "candidate-ids")
        if k == 2:
            parents = numbered.select("oid", *cols(2), F.col("i1").cast("bigint").alias("id1"), F.col("i2").cast("bigint").alias("id2"))
        else:
            known, names = p.state["ids"], cols(k)
            first = known.select(*(F.col(c) for c in cols(k - 1)), F.col("oid").alias("id1"))
            second = known.select(*(F.col(c).alias(d) for c, d in zip(cols(k - 1), [*names[: k - 2], names[-1]], strict=True)), F.col("oid").alias("id2"))
            parents = numbered.join(p.small(first, n), cols(k - 1)).join(p.small(second, n), [*names[: k - 2], names[-1]])
        held = p.state["held"]
        a = held.join(p.small(parents.select(F.col("oid").alias("child"), "id1", "id2"), n), F.col("oid") == F.col("id1")).select("tid", "child", "id2")
        b = held.select("tid", F.col("oid").alias("id2"))
        now = p.keep(a.join(b, ["tid", "id2"]).select("tid", F.col("child").alias("oid")), "held-sets")
        p.state |= {"held": now, "ids": numbered}
        return now.groupBy("oid").agg(F.count("*").alias("cnt")).join(p.small(numbered, n), "oid").select(*cols(k), "cnt")

    def keep(self, p: Prepared, k: int, frequent: DataFrame, n: int) -> None:
        if self.semi_filter_parents and k > 1:  # children of infrequent sets are no candidates
            p.state["ids"] = p.state["ids"].join(p.small(frequent.select(*cols(k)), n), cols(k), "left_semi")
            p.state["held"] = p.state["held"].join(p.state["ids"].select("oid"), "oid", "left_semi")


class PrefixCascade(Counter):
    """Level by level over the distinct prefixes of the candidates, so that work on a shared prefix is done once."""

    name = "prefix_cascade"

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        if candidates is None:
            return pairs_by_self_join(p)
        running = None
        for level in range(1, k + 1):
            prefixes = candidates.select(*cols(level))
            prefixes = p.small(prefixes.distinct() if level < k else prefixes, n)
            here = p.side(f"i{level}")
            running = here.join(prefixes, "i1") if running is None else running.join(prefixes, cols(level - 1)).join(here, ["tid", f"i{level}"])
        return tally(running, k)

    def sql(self, k: int) -> str:
        """The same plan as one SELECT over tables baskets(tid, i) and candidates(i1..ik)."""
        parts = ["l1 AS (SELECT tid, i1 FROM baskets JOIN (SELECT DISTINCT i1 FROM candidates) ON i = i1)"]
        for level in range(2, k + 1):
            names, before = ", ".join(cols(level)), ", ".join(cols(level - 1))
            source = f"(SELECT DISTINCT {names} FROM candidates)" if level < k else "candidates"
            parts.append(f"l{level} AS (SELECT l.tid, {', '.join(f'd.{c}' for c in cols(level))} FROM l{level - 1} l JOIN {source} d USING ({before}) JOIN baskets b ON b.tid = l.tid AND b.i = d.i{level})")
        return f"WITH {', '.join(parts)} SELECT {', '.join(cols(k))}, count(*) AS cnt FROM l{k} GROUP BY {', '.join(cols(k))}"


class DoubleGroup(Counter):
    """Rows that match any item of a candidate, grouped by candidate and tid, then by candidate.

    Equal baskets are folded before, and all rows of a tid lie in one partition of a size by the count of matches, so that the first grouping
    fits into memory and moves nothing.
    """

    name = "double_group"
    #: Matches that a partition should have.
    MATCHES = 1_000_000

    def __init__(self, disjunction: str = "explode"):
        self.disjunction = disjunction

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        if candidates is None:
            return folded_pairs(p)
        names = cols(k)
        exploded = candidates.select(*names, F.explode(F.array(*names)).alias("i"))
        parts = max(int(p.rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-_matches(p, exploded) // self.MATCHES))
        rows = p.folded_rows("i", k, parts)
        if self.disjunction == "literal":  # a nested loop; kept for the comparison
            any_item = reduce(lambda a, b: a | b, [F.col("i") == F.col(c) for c in names])
            matched = rows.join(p.small(candidates, n), any_item)
        else:
            matched = rows.join(p.small(exploded, None if n is None else n * k), "i")
        whole = matched.groupBy(*names, "tid").agg(F.count("*").alias("c"), F.max("w").alias("w")).where(F.col("c") == k)
        return weigh(whole, k)


def _walk(sets: list[tuple], k: int):
    """State of each candidate: the basket it was last met in, how many of its items were met there, and its support."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flat = np.array(sets, np.int32).reshape(-1)
        order = np.argsort(flat, kind="stable")
        items, starts = np.unique(flat[order], return_index=True)
        holding = dict(zip(items.tolist(), np.split(order // k, starts[1:]), strict=True)) if len(sets) else {}
        met_in, met, support = np.full(len(sets), -1), np.zeros(len(sets), np.int64), np.zeros(len(sets), np.int64)
        basket = -1
        for batch in batches:
            for place, item, weight in zip(*(batch.column(c).to_pylist() for c in ("place", "i", "w")), strict=True):
                if place == 0:
                    basket += 1
                if (at := holding.get(item)) is not None:
                    now = np.where(met_in[at] == basket, met[at] + 1, 1)
                    met[at], met_in[at] = now, basket
                    support[at[now == k]] += weight
        found = np.flatnonzero(support)
        chosen = np.array(sets, np.int32).reshape(-1, k)[found]
        yield pa.RecordBatch.from_arrays([*(pa.array(chosen[:, j]) for j in range(k)), pa.array(support[found])], [*cols(k), "cnt"])

    return run


class RowWalk(Counter):
    """Rows in the order of basket and item; each row moves on the state of the candidates that hold its item, and the last item of a candidate adds to its support.

    Tasks walk their baskets side by side and their supports are added up. Equal baskets are folded before. Candidates go to the tasks in parts.
    """

    name = "row_walk"
    #: Candidates that one walk carries.
    PART = 200_000

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        if candidates is None:
            return folded_pairs(p)
        parts = int(p.rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        rows = p.folded().where(F.size("items") >= k).repartition(parts, "tid").select(F.posexplode("items").alias("place", "i"), "w")
        schema = ", ".join(f"{c} int" for c in cols(k)) + ", cnt bigint"
        found = in_parts(p, candidates, k, n, self.PART, lambda sets: rows.mapInArrow(_walk(sets, k), schema))
        return found.groupBy(*cols(k)).agg(F.sum("cnt").alias("cnt"))
