"""Candidates of the next level: join, prune, and the negative border."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.config import MiningConfig
from rulemill.model import cols


def bounded(df: DataFrame, rows: int | None, limit: int) -> DataFrame:
    """df, marked for broadcast if it is known to have at most `limit` rows."""
    return F.broadcast(df) if rows is not None and rows <= limit else df


def join_step(f_prev: DataFrame, k: int, rows: int | None = None, limit: int = 1_000_000) -> DataFrame:
    """Pairs of (k-1)-sets that agree in all but the last item, as sorted k-sets. At k=2 there is nothing to agree in: every pair."""
    names = cols(k - 1)
    right = f_prev.select(*(F.col(c).alias(f"r_{c}") for c in names))
    shared = [F.col(c) == F.col(f"r_{c}") for c in names[:-1]]
    ascending = F.col(names[-1]) < F.col(f"r_{names[-1]}")
    condition = reduce(lambda a, b: a & b, [*shared, ascending])
    joined = f_prev.select(*names).join(bounded(right, rows, limit), condition)
    return joined.select(*names, F.col(f"r_{names[-1]}").alias(f"i{k}"))


def prune_step(candidates: DataFrame, f_prev: DataFrame, k: int, how: str = "semi_chain", rows: int | None = None, limit: int = 1_000_000) -> DataFrame:
    """Candidates all of whose (k-1)-subsets are frequent. The two parents are, so k-2 subsets remain to be probed."""
    names = cols(k)
    if how == "none" or k < 3:
        return candidates
    if how == "semi_chain":
        for drop in names[: k - 2]:
            kept = [c for c in names if c != drop]
            probe = bounded(f_prev.select(*(F.col(p).alias(f"f_{c}") for p, c in zip(cols(k - 1), kept, strict=True))), rows, limit)
            candidates = candidates.join(probe, reduce(lambda a, b: a & b, [F.col(c) == F.col(f"f_{c}") for c in kept]), "left_semi")
        return candidates
    if how == "explode_count":  # one join of all subsets; for levels that are too large for a chain of broadcasts
        parts = [F.struct(*(F.col(c).alias(p) for p, c in zip(cols(k - 1), [c for c in names if c != drop], strict=True))) for drop in names]
        subsets = candidates.select(F.struct(*names).alias("c"), F.explode(F.array(*parts)).alias("s")).select("c", "s.*")
        whole = subsets.join(f_prev.select(*cols(k - 1)), cols(k - 1)).groupBy("c").count().where(F.col("count") == k)
        return whole.select("c.*")
    raise ValueError(f"unknown prune: {how}")


def grow(f_prev: DataFrame, k: int, cfg: MiningConfig, rows: int | None = None) -> DataFrame:
    """C_k from F_(k-1), a lazy plan."""
    joined = join_step(f_prev.select(*cols(k - 1)), k, rows, cfg.broadcast_rows)
    return prune_step(joined, f_prev.select(*cols(k - 1)), k, cfg.prune, rows, cfg.broadcast_rows)


def negative_border(levels: list[DataFrame], items: DataFrame, cfg: MiningConfig) -> list[DataFrame]:
    """For each size, the minimal sets that are not frequent though all their subsets are. items: a column i1 of all items. Levels are counted, so that joins know what to broadcast."""
    out = [items.select("i1").distinct().join(levels[0].select("i1"), "i1", "left_anti")] if levels else [items.select("i1").distinct()]
    for k in range(2, len(levels) + 2):
        candidates = grow(levels[k - 2], k, cfg.but(prune="explode_count" if k > 2 else "none"), levels[k - 2].count())
        out.append(candidates.join(levels[k - 1].select(*cols(k)), cols(k), "left_anti") if k <= len(levels) else candidates)
    return out
