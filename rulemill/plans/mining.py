"""The level-wise loop: grow candidates, count them, keep the frequent ones, until a level is empty."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.config import MiningConfig
from rulemill.counting import COUNTERS
from rulemill.counting.base import Counter, Prepared
from rulemill.functions.encode import decode, dictionary, dictionary_of_all, encode
from rulemill.model import Baskets, MiningResult, PassStats, cols
from rulemill.plans.lattice import bounded
from rulemill.session import Scratch, materialise


def frequent_items(baskets: Baskets, cfg: MiningConfig) -> DataFrame:
    """Pass 1: (item, cnt)."""
    return baskets.df.groupBy("item").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= cfg.least_count(baskets.n_tx))


def _by_code(pairs: DataFrame, codes: DataFrame, n: int, limit: int) -> DataFrame:
    for c in cols(2):
        names = bounded(codes.select(F.col("item").alias(c), F.col("i").alias(f"code_{c}")), n, limit)
        pairs = pairs.join(names, c).drop(c).withColumnRenamed(f"code_{c}", c)
    return pairs


def counter_of(strategy: str | Counter) -> Counter:
    return COUNTERS[strategy]() if isinstance(strategy, str) else strategy


def mine(
    baskets: Baskets, cfg: MiningConfig, strategy: str | Counter = "tidlist", prefilter: bool = True, pair_filter: Callable[[DataFrame], DataFrame] | None = None, store_candidates: bool = True
) -> MiningResult:
    """All frequent itemsets, by one counter or by one that chooses for each pass (`adaptive`).

    Baskets are encoded and restricted to frequent items once and written to the shared folder; each level is written too, so a lost
    executor costs one pass at most. What only the run needs (baskets, candidates, lists, copies) goes when it ends.
    prefilter=False leaves infrequent items in (they get codes as well), for comparison. pair_filter takes the frequent pairs by name and returns those that may stay.
    store_candidates=False hands candidates to the counter as a plan that is part of its query, without a table and without their number.
    """
    if strategy == "adaptive":
        from rulemill.plans.adaptive import Adaptive

        strategy = Adaptive()
    counter, limit = counter_of(strategy), cfg.broadcast_rows
    with Scratch(baskets.df.sparkSession, "mine") as tmp:
        began = time.perf_counter()
        baskets = baskets.stored(tmp)
        least = cfg.least_count(baskets.n_tx)
        f1 = materialise(frequent_items(baskets, cfg), "level")
        n = f1.count()
        result = MiningResult([f1.select(F.col("item").alias("i1"), "cnt")], baskets.n_tx, [PassStats(1, None, n, 0.0, time.perf_counter() - began, "group")])
        if not n or cfg.max_len == 1:
            return result
        began = time.perf_counter()
        codes = materialise(dictionary(f1) if prefilter else dictionary_of_all(baskets.df.select("item")), "codes")
        n_codes = n if prefilter else codes.count()
        rows = tmp.keep(encode(baskets.df, codes, n_codes, limit), "baskets")
        p = Prepared(rows, baskets.n_tx, n_codes, cfg, rows.count(), prefilter, tmp=tmp)
        counter.prepare(p)
        result.s_prepare = time.perf_counter() - began
        previous = tmp.keep(f1.join(bounded(codes, n_codes, limit), "item").select(F.col("i").alias("i1"), "cnt"), "level")
        for k in cfg.lengths():
            if n < k:  # a k-set has k frequent subsets
                break
            began = time.perf_counter()
            shortcut = k == 2 and counter.pass2_shortcut
            candidates, n_candidates = None, n * (n - 1) // 2 if k == 2 else None
            if not shortcut:
                candidates = counter.generate(p, previous, k, n)
                if store_candidates:
                    candidates = tmp.keep(candidates, "candidates")
                    n_candidates = candidates.count()
                    if not n_candidates:
                        break
            generated = time.perf_counter()
            counted = counter.count(p, k, candidates, n_candidates).where(F.col("cnt") >= least)
            if shortcut and not prefilter:
                single = previous.select("i1")
                counted = counted.join(bounded(single, n, limit), "i1", "left_semi").join(bounded(single.withColumnRenamed("i1", "i2"), n, limit), "i2", "left_semi")
            if k == 2 and pair_filter:
                counted = _by_code(pair_filter(decode(counted, codes, 2, n_codes, limit)), codes, n_codes, limit)
            level = materialise(counted.select(*cols(k), "cnt"), "level")
            n = level.count()
            scans = p.state.pop("scans", 1)
            result.passes.append(PassStats(k, n_candidates, n, generated - began, time.perf_counter() - generated, getattr(counter, "last", counter.name), scans))
            if not n:
                break
            counter.keep(p, k, level, n)
            result.levels.append(decode(level, codes, k, n_codes, limit))
            previous = level
        result.choices, result.written = getattr(counter, "choices", []), tmp.written
        counter.close(p)
    return result
