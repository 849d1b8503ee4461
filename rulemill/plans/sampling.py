"""Mining a sample, then verifying it and its negative border over everything, with any counter or through any coupling."""

from __future__ import annotations

from collections.abc import Callable
from decimal import Decimal

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.config import MiningConfig
from rulemill.counting.base import Prepared
from rulemill.counting.enumerating import EnumerateFiltered, tree_hits
from rulemill.functions.encode import decode, dictionary, encode
from rulemill.functions.primitives import gather
from rulemill.kernels.hash_tree import HashTree
from rulemill.model import Baskets, MiningResult, PassStats, cols
from rulemill.plans.lattice import bounded, grow, negative_border
from rulemill.plans.mining import counter_of, mine
from rulemill.session import Scratch, materialise

#: Candidates of any lengths that one scan verifies.
PART = EnumerateFiltered.PART


def sample_of(baskets: Baskets, percent: int, seed: int = 0) -> Baskets:
    """Baskets whose hashed tid falls into the share: whole baskets, deterministic."""
    rows = baskets.df.where(F.pmod(F.xxhash64("tid", F.lit(seed)), F.lit(100)) < percent)
    return Baskets(rows)


def mine_by_sample(baskets: Baskets, cfg: MiningConfig, percent: int = 10, factor: str = "1.0", counter: str = "tidlist", seed: int = 0, coupling: str | None = None) -> MiningResult:
    """Exact result. The sample is mined at factor * min_support and verified with its negative border; if a set of the border proves frequent, what it makes possible is verified too.

    Without a coupling, `counter` mines the sample and counts each length of the sets to be verified. With one of the couplings, that mines the
    sample, and its kernel verifies sets of all lengths in one scan (one for every PART sets).
    """
    from rulemill.coupling.kernels import COUPLINGS

    limit, lower = cfg.broadcast_rows, cfg.but(min_support=Decimal(str(cfg.min_support)) * Decimal(factor))
    with Scratch(baskets.df.sparkSession, "sample") as tmp:
        baskets = baskets.stored(tmp)
        least = cfg.least_count(baskets.n_tx)
        sample = sample_of(baskets, percent, seed)
        guess = COUPLINGS[coupling](sample, lower) if coupling else mine(sample, lower, counter)
        # codes of all items that are frequent; singles are counted by grouping, which is the border's first level
        single = materialise(baskets.df.groupBy("item").agg(F.count("*").alias("cnt")).where(F.col("cnt") >= least), "level")
        codes = materialise(dictionary(single), "codes")
        n_codes = codes.count()
        p = Prepared(baskets.df, baskets.n_tx, n_codes, cfg, tmp=tmp)
        if coupling not in ("cursor", "inengine"):
            p.rows = tmp.keep(encode(baskets.df, codes, n_codes, limit), "baskets")
            p.n_rows = p.rows.count()
        verify = VERIFY[coupling](p, baskets, codes) if coupling in VERIFY else _by_length(p, counter if coupling is None else "adaptive")
        first = tmp.keep(single.join(bounded(codes, n_codes, limit), "item").select(F.col("i").alias("i1"), "cnt"), "level")
        guessed = [tmp.keep(_encoded(f, codes, k, n_codes, limit), "guess") for k, f in enumerate(guess.levels, 1)]
        border = negative_border(guessed, codes.select(F.col("i").alias("i1")), cfg)
        todo = {k: tmp.keep(_union(guessed[k - 1] if k <= len(guessed) else None, border[k - 1] if k <= len(border) else None, k), "verified") for k in range(2, max(len(guessed), len(border)) + 1)}
        holds = not guessed or first.join(guessed[0], "i1", "left_anti").isEmpty()
        passes, asked, known, scans = [], {}, {}, 0
        while any(not sets.isEmpty() for sets in todo.values()):
            found, used = verify(todo)
            scans += used
            fresh = {k: tmp.keep(f.where(F.col("cnt") >= least), "frequent") for k, f in found.items()}
            passes.append(PassStats(len(passes) + 2, sum(s.count() for s in todo.values()), sum(f.count() for f in fresh.values()), 0.0, 0.0, f"{coupling or counter}, verification {len(passes) + 1}", used))
            for k, sets in todo.items():
                asked[k] = asked[k].unionByName(sets) if k in asked else sets
                known[k] = known[k].unionByName(fresh[k]) if k in known else fresh[k]
            if len(passes) == 1 and holds and all(f.join(guessed[k - 1], cols(k), "left_anti").isEmpty() if k <= len(guessed) else f.isEmpty() for k, f in fresh.items()):
                break  # nothing of the border is frequent, so nothing beyond it is
            todo = _missing(first, known, asked, cfg, tmp)
        levels = [single.select(F.col("item").alias("i1"), "cnt")]
        for k in sorted(known):
            f = materialise(known[k].select(*cols(k), "cnt"), "level")
            if not f.isEmpty():
                levels.append(decode(f, codes, k, n_codes, limit))
        return MiningResult(levels, baskets.n_tx, passes, choices=[{"scans": scans}], written=dict(tmp.written))


def _missing(first: DataFrame, known: dict[int, DataFrame], asked: dict[int, DataFrame], cfg: MiningConfig, tmp: Scratch) -> dict[int, DataFrame]:
    """Candidates that the known frequent sets allow but that were not verified."""
    todo, previous = {}, first
    for k in cfg.lengths():
        n = previous.count()
        if not n:
            break
        candidates = grow(previous, k, cfg, n)
        missing = tmp.keep(candidates.join(asked[k], cols(k), "left_anti") if k in asked else candidates, "missing")
        if not missing.isEmpty():
            todo[k] = missing
        if k not in known:
            break
        previous = known[k]
    return todo


def _encoded(level: DataFrame, codes: DataFrame, k: int, n: int, limit: int) -> DataFrame:
    """A level of names as codes; sets with an item that is not frequent overall go."""
    for c in cols(k):
        level = level.join(bounded(codes.select(F.col("item").alias(c), F.col("i").alias(f"code_{c}")), n, limit), c).drop(c).withColumnRenamed(f"code_{c}", c)
    return level.select(*cols(k), "cnt")


def _union(a: DataFrame | None, b: DataFrame | None, k: int) -> DataFrame:
    parts = [x.select(*cols(k)) for x in (a, b) if x is not None]
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1]).distinct()


Verified = tuple[dict[int, DataFrame], int]
Sets = dict[int, DataFrame]


def _by_length(p: Prepared, counter: str) -> Callable[[Sets], Verified]:
    """Each length with the counter's own query: as many scans as lengths."""
    from rulemill.plans.adaptive import Adaptive

    method = Adaptive() if counter == "adaptive" else counter_of(counter)
    method.prepare(p)

    def verify(todo: Sets) -> Verified:
        found, scans = {}, 0
        for k, sets in todo.items():
            n = sets.count()
            if n:
                found[k] = p.keep(method.count(p, k, sets, n).select(*cols(k), "cnt"), "counted")
                scans += p.state.pop("scans", 1)
            else:
                found[k] = sets.withColumn("cnt", F.lit(0).cast("bigint"))
        return found, scans

    return verify


def _in_one_scan(p: Prepared, scan: Callable[[list[tuple]], DataFrame]) -> Callable[[Sets], Verified]:
    """Sets of all lengths together, PART at a time. scan: (n, cnt) of the sets by their place."""

    def verify(todo: Sets) -> Verified:
        every = None
        for k, sets in todo.items():
            one = sets.select(F.array(*cols(k)).alias("s"))
            every = one if every is None else every.unionByName(one)
        parts, found = -(-every.count() // PART) or 1, None
        for j in range(parts):
            mine_ = [tuple(r["s"]) for r in every.where(F.pmod(F.xxhash64("s"), F.lit(parts)) == j).collect()]  # about PART rows
            names = p.rows.sparkSession.createDataFrame(pa.table({"n": pa.array(range(len(mine_)), pa.int32()), "s": pa.array(mine_, pa.list_(pa.int32()))}))
            here = p.keep(scan(mine_).groupBy("n").agg(F.sum("cnt").alias("cnt")).join(F.broadcast(names), "n").select("s", "cnt"), "counted")
            found = here if found is None else found.unionByName(here)
        return {k: found.where(F.size("s") == k).select(*(F.col("s")[j].alias(c) for j, c in enumerate(cols(k))), "cnt") for k in todo}, parts

    return verify


def _tree(baskets: DataFrame) -> Callable[[list[tuple]], DataFrame]:
    return lambda sets: baskets.select("items").mapInArrow(tree_hits(sets), "n int, cnt bigint")


def _verify_in_engine(p: Prepared, baskets: Baskets, codes: DataFrame) -> Callable[[Sets], Verified]:
    return _in_one_scan(p, _tree(gather(encode(baskets.df, codes, p.n_items, p.cfg.broadcast_rows), "tid", "i")))


def _verify_cached(p: Prepared, baskets: Baskets, codes: DataFrame) -> Callable[[Sets], Verified]:
    return _in_one_scan(p, _tree(p.keep(p.horizontal(), "cached-baskets")))


def _verify_row_function(p: Prepared, baskets: Baskets, codes: DataFrame) -> Callable[[Sets], Verified]:
    from rulemill.coupling.kernels import matcher

    rows = p.keep(p.horizontal(), "row-function")
    return _in_one_scan(p, lambda sets: rows.select(F.explode(matcher(sets)("items")).alias("n")).groupBy("n").agg(F.count("*").alias("cnt")))


def _verify_cursor(p: Prepared, baskets: Baskets, codes: DataFrame) -> Callable[[Sets], Verified]:
    from rulemill.coupling.kernels import baskets_of

    encoded = encode(baskets.df, codes, p.n_items, p.cfg.broadcast_rows).withColumnRenamed("i", "item")

    def scan(sets: list[tuple]) -> DataFrame:
        tree = HashTree(sets)
        for items, w in baskets_of(encoded):
            tree.add(items, w)
        return p.rows.sparkSession.createDataFrame(pa.table({"n": pa.array(range(len(sets)), pa.int32()), "cnt": pa.array(tree.hits, pa.int64())}))

    return _in_one_scan(p, scan)


VERIFY = {"cursor": _verify_cursor, "inengine": _verify_in_engine, "cached": _verify_cached, "rowudf": _verify_row_function}
