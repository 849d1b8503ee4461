"""One counter for each pass: the cheapest of enumerate_join, enumerate_tally and tidlist by the cost formulas."""

from __future__ import annotations

from dataclasses import replace
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulemill.counting.base import Counter, Prepared
from rulemill.counting.enumerating import EnumerateJoin, EnumerateTally
from rulemill.counting.tidlist import TidList
from rulemill.plans import costs


#: Unit costs relative to one emitted combination: a word intersection handles 64 tids; combinations leave through generated code, tallies through Arrow.
TYPICAL = costs.UnitCosts(emit=1.0, join=1.0, group=1.5, group_inside=0.8, blob=1 / 32, intersect=1 / 32)


@lru_cache(maxsize=8)
def calibrated(application: str) -> costs.UnitCosts:
    """Unit costs measured once on the running application; a list entry stands for a word of 64 tids."""
    spark = SparkSession.getActiveSession()
    found = costs.calibrate(spark)
    return replace(found, blob=found.blob / 32, intersect=found.intersect / 32)


class Adaptive(Counter):
    """Decides with what is known after the pass before: frequent items, the histogram of basket lengths, the sizes of the levels and the sum of
    their counts. A candidate cannot be held more often than its subsets, so their mean count stands for its own; a candidate's prefixes are
    frequent sets, so there are no more of them than those. Neither needs a job beyond the sum."""

    name = "adaptive"

    def __init__(self, units: costs.UnitCosts | None = None, calibrate: bool = False):
        self.units, self.calibrate = units or TYPICAL, calibrate
        self.methods: dict[str, Counter] = {c.name: c for c in (EnumerateJoin(), EnumerateTally(), TidList())}
        self.choices: list[dict] = []
        self.last = self.name
        self.sizes: dict[int, int] = {}
        self.mean_support = 0.0

    def prepare(self, p: Prepared) -> None:
        if self.calibrate:
            self.units = calibrated(p.rows.sparkSession.sparkContext.applicationId)

    def inputs(self, p: Prepared) -> costs.CostInputs:
        if "inputs" not in p.state:
            lengths = p.rows.groupBy("tid").count().groupBy("count").agg(F.count("*").alias("t")).collect()
            p.state["inputs"] = costs.CostInputs(p.n_rows, p.n_tx, p.n_items, p.n_items, p.n_rows, {r["count"]: r["t"] for r in lengths})
        return p.state["inputs"]

    def estimates(self, p: Prepared, k: int, n: int) -> dict[str, float]:
        x, u = self.inputs(p), self.units
        setup = 0.0 if "lists" in p.state else u.group * x.Rf
        if k == 2:
            cells = self.methods["enumerate_tally"].cells
            return {"enumerate_join": costs.enumerate_join(x, u, 2, 0, n), "enumerate_tally": costs.enumerate_tally(x, u, n, cells=cells), "tidlist": setup + costs.tidlist(x, u, n)}
        supports = min(x.combinations(k), n * self.mean_support)
        calls = n + sum(min(n, self.sizes.get(j, n)) for j in range(2, k))
        return {"enumerate_join": costs.enumerate_join(x, u, k, supports, n), "tidlist": setup + costs.tidlist(x, u, calls)}

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        n = candidates.count() if n is None else n
        found = self.estimates(p, k, n)
        self.last = min(found, key=found.get)
        self.choices.append({"k": k, "chosen": self.last} | found)
        method = self.methods[self.last]
        if self.last == "tidlist" and "lists" not in p.state:
            method.prepare(p)
        return method.count(p, k, candidates, n)

    def keep(self, p: Prepared, k: int, frequent: DataFrame, n: int) -> None:
        self.sizes[k] = n
        self.mean_support = (frequent.agg(F.sum("cnt")).first()[0] or 0) / max(1, n)
