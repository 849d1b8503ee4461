"""Basket tables, itemset tables and their shapes."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.session import Scratch


def cols(k: int, prefix: str = "i") -> list[str]:
    """Column names i1..ik."""
    return [f"{prefix}{j}" for j in range(1, k + 1)]


def as_basket_set(df: DataFrame) -> DataFrame:
    """(tid, item) as a set: no nulls, no repeats."""
    return df.select("tid", "item").dropna().distinct()


@dataclass
class Baskets:
    """A basket set, and the number of baskets in it, which is counted when it is first asked for."""

    df: DataFrame
    known_tx: int | None = None

    @classmethod
    def of(cls, df: DataFrame) -> Baskets:
        return cls(as_basket_set(df))

    @property
    def n_tx(self) -> int:
        if self.known_tx is None:
            self.known_tx = self.df.agg(F.countDistinct("tid")).first()[0]
        return self.known_tx

    def stored(self, tmp: Scratch) -> Baskets:
        """The same from a table: whatever made the basket set is run once."""
        return Baskets(tmp.keep(self.df, "source"), self.known_tx)


@dataclass
class PassStats:
    """What one pass did."""

    k: int
    n_candidates: int | None
    n_frequent: int
    s_generate: float
    s_count: float
    strategy: str
    #: Scans of the baskets.
    scans: int = 1


@dataclass
class MiningResult:
    """levels[k-1] has columns i1..ik, cnt; items are names. passes and prep describe the run."""

    levels: list[DataFrame]
    n_tx: int
    passes: list[PassStats] = field(default_factory=list)
    s_prepare: float = 0.0
    choices: list[dict] = field(default_factory=list)
    #: Bytes of scratch tables by what they hold.
    written: dict[str, int] = field(default_factory=dict)

    def itemsets(self) -> DataFrame:
        """items ARRAY, k, cnt, support: the shape at rest."""
        return merge_levels(self.levels, self.n_tx)

    def listed(self) -> DataFrame:
        """items joined by commas, len, cnt: sets of any size in three columns."""
        return self.itemsets().select(F.array_join(F.transform("items", lambda x: x.cast("string")), ",").alias("items"), F.col("k").alias("len"), "cnt")

    def wide(self, width: int) -> DataFrame:
        """One row of `width` item columns for each set, padded with nulls; len, cnt."""
        return widen(self.itemsets(), width)


def merge_levels(levels: list[DataFrame], n_tx: int) -> DataFrame:
    parts = [f.select(F.array(*cols(k)).alias("items"), F.lit(k).alias("k"), "cnt") for k, f in enumerate(levels, 1)]
    merged = parts[0]
    for p in parts[1:]:
        merged = merged.unionByName(p)
    return merged.withColumn("support", F.col("cnt") / F.lit(float(n_tx or 1)))


def widen(itemsets: DataFrame, width: int) -> DataFrame:
    """Null-padded fixed-width form."""
    return itemsets.select(*(F.get("items", F.lit(j - 1)).alias(f"i{j}") for j in range(1, width + 1)), F.col("k").alias("len"), "cnt")
