"""The cost model of a pass: parameters known after the pass before, formulas for each counter, calibration of unit costs."""

from __future__ import annotations

import time
from dataclasses import dataclass
from functools import reduce
from math import comb

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulemill.model import Baskets, cols
from rulemill.plans.lattice import bounded


@dataclass
class CostInputs:
    """R rows, T baskets, I items; F1, Rf, Nf of the frequent items; histogram: baskets by number of frequent items (bounded by the longest basket)."""

    R: int
    T: int
    I: int  # noqa: E741
    F1: int
    Rf: int
    histogram: dict[int, int]

    @property
    def N(self) -> float:
        return self.R / max(1, self.T)

    @property
    def Nf(self) -> float:
        return self.Rf / max(1, self.T)

    def combinations(self, k: int, exact: bool = True) -> float:
        """k-combinations of frequent items in all baskets: exact from the histogram, or from the mean length."""
        if exact:
            return float(sum(comb(n, k) * t for n, t in self.histogram.items()))
        product = reduce(lambda a, j: a * max(0.0, self.Nf - j), range(k), 1.0)
        return self.T * product / reduce(lambda a, j: a * (j + 1), range(k), 1)


@dataclass
class UnitCosts:
    """Seconds for a combination to leave a function, a joined row, a grouped row, a row grouped inside a function, a list entry read, a list entry intersected."""

    emit: float = 1.0
    join: float = 1.0
    group: float = 1.0
    group_inside: float = 1.0
    blob: float = 1.0
    intersect: float = 1.0


def profile(baskets: Baskets, f1: DataFrame) -> CostInputs:
    """f1: (item, cnt)."""
    r, items = baskets.df.agg(F.count("*"), F.countDistinct("item")).first()
    n = f1.count()
    frequent = baskets.df.join(bounded(f1.select("item"), n, 1_000_000), "item", "left_semi")
    lengths = frequent.groupBy("tid").count().groupBy("count").agg(F.count("*").alias("t")).collect()  # a row for each length
    rf = sum(x["count"] * x["t"] for x in lengths)
    return CostInputs(r, baskets.n_tx, items, n, rf, {x["count"]: x["t"] for x in lengths})


def support_upper_bound(candidates: DataFrame, f_prev: DataFrame, k: int) -> DataFrame:
    """(i1..ik, bound): the least support of a candidate's (k-1)-subsets."""
    names = cols(k)
    for drop in names:
        kept = [c for c in names if c != drop]
        side = f_prev.select(*(F.col(p).alias(c) for p, c in zip(cols(k - 1), kept, strict=True)), F.col("cnt").alias(f"cnt_{drop}"))
        candidates = candidates.join(side, kept)
    return candidates.select(*names, F.least(*(F.col(f"cnt_{c}") for c in names)).alias("bound"))


def prefix_counts(candidates: DataFrame, k: int) -> list[int]:
    """Distinct prefixes of lengths 2..k: list intersections of a pass that shares prefixes."""
    return list(candidates.agg(*(F.countDistinct(*cols(j)) for j in range(2, k + 1))).first())


def enumerate_join(x: CostInputs, u: UnitCosts, k: int, supports: float, n_candidates: float, exact: bool = True) -> float:
    found = x.combinations(k, exact)
    filtering = u.join * x.Rf
    if k == 2:
        return filtering + found * u.emit + found * u.group
    return filtering + found * u.emit + found * u.join + supports * u.group


def enumerate_tally(x: CostInputs, u: UnitCosts, n_frequent: float, exact: bool = True, cells: int | None = None) -> float:
    """cells: places of a task's triangular array; where the pairs need more, each costs as much as a grouped row."""
    each = u.group_inside if cells is None or x.F1 * x.F1 <= cells else u.group
    return u.join * x.Rf + x.combinations(2, exact) * each + n_frequent * u.emit


def enumerate_filtered(x: CostInputs, u: UnitCosts, k: int, supports: float, n_candidates: float, executors: int = 1) -> float:
    """Candidates are shipped once to each executor, not with each row."""
    return executors * k * n_candidates * u.blob + supports * (u.emit + u.group)


def enumerate_stored(x: CostInputs, u: UnitCosts, k: int, supports: float, n_candidates: float, exact: bool = True) -> float:
    return x.Rf * u.blob + enumerate_join(x, u, k, supports, n_candidates, exact)


def tidlist(x: CostInputs, u: UnitCosts, calls: float) -> float:
    """Each call reads two lists of average length and intersects them."""
    each = 2 * x.Rf / max(1, x.F1)
    return calls * (u.blob + u.intersect) * each


def calibrate(spark: SparkSession, rows: int = 200_000) -> UnitCosts:
    """Unit costs in seconds for a million rows on this session, from small generated inputs."""
    ids = spark.range(rows).select(F.col("id"), (F.col("id") % 1000).alias("g"))

    def seconds(df: DataFrame) -> float:
        began = time.perf_counter()
        df.agg(F.sum(F.xxhash64(*df.columns) % 7)).collect()
        return (time.perf_counter() - began) * 1e6 / rows

    seconds(ids)
    base = seconds(ids)
    over = lambda df: max(1e-3, seconds(df) - base)
    return UnitCosts(
        emit=over(ids.select(F.explode(F.array("id", "g")).alias("x"))) / 2,
        join=over(ids.join(F.broadcast(spark.range(1000).withColumnRenamed("id", "g")), "g")),
        group=over(ids.groupBy("g").count()),
        group_inside=over(ids.groupBy("g").count()) / 2,
        blob=over(ids.select(F.array("id", "g").alias("x"))) / 2,
        intersect=over(ids.select(F.col("id").bitwiseAND(F.col("g")).alias("x"))),
    )
