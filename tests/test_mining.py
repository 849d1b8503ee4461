"""Worked examples, brute force over all subsets, cross-method equality, and an independent library."""

import random
from collections import Counter as Bag
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from rulemill.config import MiningConfig
from rulemill.counting import COUNTERS
from rulemill.coupling.kernels import COUPLINGS, mine_cursor
from rulemill.kernels.hash_tree import HashTree
from rulemill.model import Baskets, merge_levels, widen
from rulemill.plans import costs, lattice
from rulemill.plans.adaptive import Adaptive
from rulemill.plans.mining import mine
from rulemill.plans.rules import compact_rules, rules_by_consequent, rules_by_subsets
from rulemill.plans.sampling import mine_by_sample
from rulemill.sources.views import view


def brute(rows, least, longest=9):
    baskets = {}
    for tid, item in rows:
        if tid is not None and item is not None:
            baskets.setdefault(tid, set()).add(item)
    bag = Bag()
    for items in baskets.values():
        for k in range(1, min(longest, len(items)) + 1):
            bag.update(combinations(sorted(items), k))
    return {s: c for s, c in bag.items() if c >= least}


def found(result):
    return {tuple(r["items"]): r["cnt"] for r in result.itemsets().collect()}


def random_rows(seed, n=40, items="abcdefg"):
    rng = random.Random(seed)
    rows = [(t, i) for t in range(n) for i in rng.sample(items, rng.randint(1, len(items) - 1))]
    return rows + rows[:5] + [(None, "a"), (1, None)]


def frame(spark, rows):
    return spark.createDataFrame(rows, "tid long, item string")


@pytest.mark.parametrize("strategy", [*COUNTERS, "adaptive"])
def test_every_counter_equals_brute_force(spark, strategy):
    rows = random_rows(3)
    cfg = MiningConfig("0.25")
    b = Baskets.of(frame(spark, rows))
    assert b.n_tx == 40
    assert found(mine(b, cfg, strategy)) == brute(rows, cfg.least_count(40))


@pytest.mark.parametrize("name", [n for n in COUPLINGS if n != "sql"])
def test_couplings_equal_brute_force(spark, name):
    rows, cfg = random_rows(4), MiningConfig("0.3")
    assert found(COUPLINGS[name](Baskets.of(frame(spark, rows)), cfg)) == brute(rows, cfg.least_count(40))


def test_cursor_refuses_large_views(spark):
    with pytest.raises(ValueError):
        mine_cursor(Baskets.of(frame(spark, random_rows(1))), MiningConfig("0.3"), max_rows=3)


def test_threshold_is_strict_exact_and_can_be_inclusive():
    assert MiningConfig("0.29").least_count(100) == 30
    assert MiningConfig("0.29", support_cmp="ge").least_count(100) == 29
    assert MiningConfig("0").least_count(10) == 1 and MiningConfig("1").least_count(10) == 11


def test_edge_inputs(spark):
    cfg = MiningConfig("0.5", support_cmp="ge")
    empty = mine(Baskets.of(frame(spark, [])), cfg)
    assert found(empty) == {}
    assert found(mine(Baskets.of(frame(spark, [(1, "a")])), cfg)) == {("a",): 1}
    assert found(mine(Baskets.of(frame(spark, [(1, "a"), (1, "a"), (1, "b")])), cfg)) == {("a",): 1, ("b",): 1, ("a", "b"): 1}


def test_candidate_example(spark):
    f3 = spark.createDataFrame([(1, 2, 3), (1, 2, 4), (1, 3, 4), (1, 3, 5), (2, 3, 4)], "i1 int, i2 int, i3 int")
    joined = lattice.join_step(f3, 4)
    assert sorted(map(tuple, joined.collect())) == [(1, 2, 3, 4), (1, 3, 4, 5)]
    for how in ("semi_chain", "explode_count"):
        assert [tuple(r) for r in lattice.prune_step(joined, f3, 4, how).collect()] == [(1, 2, 3, 4)]


def test_padded_form(spark):
    level = spark.createDataFrame([("a", "b", 3)], "i1 string, i2 string, cnt long")
    single = spark.createDataFrame([("a", 4)], "i1 string, cnt long")
    rows = {tuple(r) for r in widen(merge_levels([single, level], 10), 3).collect()}
    assert rows == {("a", None, None, 1, 4), ("a", "b", None, 2, 3)}


def test_rules_agree_and_keep_ties(spark):
    rows, cfg = random_rows(8), MiningConfig("0.2", "0.5")
    sets = brute(rows, cfg.least_count(40))
    want = {(a, tuple(x for x in s if x not in a)) for s, c in sets.items() for k in range(1, len(s)) for a in combinations(s, k) if 2 * c >= sets[a]}
    itemsets = mine(Baskets.of(frame(spark, rows)), cfg).itemsets()
    for how in (rules_by_subsets, rules_by_consequent):
        assert {(tuple(r["antecedent"]), tuple(r["consequent"])) for r in how(itemsets, cfg).collect()} == want
    compact = compact_rules(rules_by_subsets(itemsets, cfg)).first()
    assert 0 < compact["split"] < len(compact["items"])


@pytest.mark.parametrize("percent,factor", [(50, "1.0"), (10, "0.8")])
def test_sampling_is_exact(spark, percent, factor):
    rows, cfg = random_rows(11, 120), MiningConfig("0.3")
    assert found(mine_by_sample(Baskets.of(frame(spark, rows)), cfg, percent, factor)) == brute(rows, cfg.least_count(120))


def test_spark_fpgrowth_agrees(spark, sf):
    from pyspark.ml.fpm import FPGrowth

    b = Baskets.of(view(spark, sf, "order_type"))
    cfg = MiningConfig("0.05", support_cmp="ge")
    lists = b.df.groupBy("tid").agg(F.collect_list("item").alias("items"))
    other = {tuple(sorted(r["items"])): r["freq"] for r in FPGrowth(minSupport=0.05).fit(lists).freqItemsets.collect()}
    assert found(mine(b, cfg, "prefix_cascade")) == other


def test_hash_tree():
    sets = [(1,), (1, 3), (2, 3, 5), (1, 2, 3)]
    tree = HashTree(sets)
    for items in ([1, 2, 3], [2, 3, 4, 5], [6], []):
        assert {sets[n] for n in tree.matches(items)} == {s for s in sets if set(s) <= set(items)}


def test_cost_model_prefers_as_described(spark):
    x = costs.CostInputs(R=1000, T=100, I=10, F1=10, Rf=1000, histogram={10: 100})
    assert x.combinations(2) == 4500 and x.combinations(2, exact=False) == pytest.approx(4500)
    u = costs.UnitCosts()
    assert costs.enumerate_join(x, u, 2, 0, 0) == 1000 + 2 * 4500
    assert costs.tidlist(x, u, 45) == 45 * 2 * 200
    # many frequent items in short baskets: combinations; long baskets: tallies or lists
    short = costs.CostInputs(10_000, 5_000, 5_000, 5_000, 10_000, {2: 5_000})
    assert costs.enumerate_join(short, u, 2, 0, 0) < costs.tidlist(short, u, 5_000 * 4_999 / 2)


def test_adaptive_explains_itself(spark, sf):
    result = mine(Baskets.of(view(spark, sf, "order_brand")), MiningConfig("0.01", max_len=3), Adaptive())
    assert [c["k"] for c in result.choices][:1] == [2] and all(c["chosen"] in c for c in result.choices)


def test_bound_is_above_true_support(spark, sf):
    b, cfg = Baskets.of(view(spark, sf, "order_type")), MiningConfig("0.05")
    levels = mine(b, cfg).levels
    bounds = costs.support_upper_bound(lattice.grow(levels[1], 3, cfg), levels[1], 3)
    assert bounds.join(levels[2], ["i1", "i2", "i3"]).where("bound < cnt").isEmpty()


def test_plans(spark, sf):
    """Pass 2 of the self-join has no cartesian product, exploded candidates no nested loop, JVM paths no Python."""
    from rulemill.counting.base import Prepared, pairs_by_self_join

    rows = view(spark, sf, "order_supp").select("tid", F.col("item").cast("int").alias("i")).distinct()
    p = Prepared(rows, 10, 10, MiningConfig())
    candidates = spark.createDataFrame([(1, 2, 3)], "i1 int, i2 int, i3 int")

    def plan(df):
        return df._jdf.queryExecution().executedPlan().toString()

    assert "Cartesian" not in plan(pairs_by_self_join(p)) and "NestedLoop" not in plan(pairs_by_self_join(p))
    assert "NestedLoop" not in plan(COUNTERS["double_group"]().count(p, 3, candidates, 1))
    assert "NestedLoop" in plan(COUNTERS["double_group"](disjunction="literal").count(p, 3, candidates, 1))
    assert "Python" not in plan(COUNTERS["enumerate_join"]().count(p, 3, candidates, 1))
    scan = plan(view(spark, sf, "order_supp"))
    assert "l_comment" not in scan and "ReadSchema: struct<l_orderkey:bigint,l_suppkey:bigint>" in scan
