"""The counting protocol, and what all counters share."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.config import MiningConfig
from rulemill.model import cols
from rulemill.plans.lattice import bounded, grow
from rulemill.session import Scratch, materialise


@dataclass
class Prepared:
    """Baskets as a counter sees them: rows (tid, i) with integer codes, only frequent items (or all, if filtered is False), and state between passes."""

    rows: DataFrame
    n_tx: int
    n_items: int
    cfg: MiningConfig
    n_rows: int = 0
    filtered: bool = True
    state: dict = field(default_factory=dict)
    #: Where counters store what lives as long as the run.
    tmp: Scratch | None = None

    def keep(self, df: DataFrame, label: str) -> DataFrame:
        return self.tmp.keep(df, label) if self.tmp else materialise(df, label)

    def side(self, name: str) -> DataFrame:
        """The rows with the item column renamed, for self-joins."""
        return self.rows.select("tid", F.col("i").alias(name))

    def horizontal(self) -> DataFrame:
        """(tid, items): sorted arrays. Rows are a set already."""
        return self.rows.groupBy("tid").agg(F.sort_array(F.collect_list("i")).alias("items"))

    def folded(self) -> DataFrame:
        """(tid, items, w): baskets of at least two items, those of equal items as one of weight w, under the least of their tids. Stored once.
        Where items are few and baskets short, as many baskets remain as there are contents, however large the table is."""
        if "folded" not in self.state:
            alike = self.horizontal().where(F.size("items") > 1).groupBy("items").agg(F.min("tid").alias("tid"), F.count("*").alias("w"))
            self.state["folded"] = self.keep(alike.select("tid", "items", "w"), "folded-baskets")
        return self.state["folded"]

    def folded_rows(self, name: str = "i", least: int = 2, parts: int | None = None) -> DataFrame:
        """(tid, item, w) of the folded baskets of `least` items; in `parts` partitions by tid if that is given."""
        whole = self.folded().where(F.size("items") >= least)
        return (whole.repartition(parts, "tid") if parts else whole).select("tid", F.explode("items").alias(name), "w")

    def small(self, df: DataFrame, n: int | None) -> DataFrame:
        return bounded(df, n, self.cfg.broadcast_rows)


class Counter:
    """Counts candidates. count() returns (i1..ik, cnt) of at least all frequent k-sets; the caller applies the threshold, so a superset is safe."""

    name = "counter"
    #: Pass 2 needs no candidate table.
    pass2_shortcut = True

    def prepare(self, p: Prepared) -> None:
        """One-time work before pass 2."""

    def generate(self, p: Prepared, previous: DataFrame, k: int, n: int) -> DataFrame:
        """C_k from F_(k-1), which has n sets."""
        return grow(previous, k, p.cfg, n)

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        raise NotImplementedError

    def keep(self, p: Prepared, k: int, frequent: DataFrame, n: int) -> None:
        """Called with F_k and its size after each pass."""

    def close(self, p: Prepared) -> None:
        """Drop the state; its tables lie in p.tmp, which goes with the run."""
        p.state.clear()


def pairs_by_self_join(p: Prepared) -> DataFrame:
    """All pairs of items in a basket, counted: equal tid, ascending items; no candidate table."""
    joined = p.side("i1").join(p.side("i2"), "tid").where("i1 < i2")
    return joined.groupBy("i1", "i2").agg(F.count("*").alias("cnt"))


def folded_pairs(p: Prepared) -> DataFrame:
    """The same over folded baskets."""
    joined = p.folded_rows("i1").join(p.folded_rows("i2").drop("w"), "tid").where("i1 < i2")
    return weigh(joined, 2)


def weigh(df: DataFrame, k: int) -> DataFrame:
    return df.groupBy(*cols(k)).agg(F.sum("w").alias("cnt"))


def tally(df: DataFrame, k: int) -> DataFrame:
    return df.groupBy(*cols(k)).agg(F.count("*").alias("cnt"))
