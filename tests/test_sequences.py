"""Sequences by brute force and for each branch of the time rules; taxonomies; primitives."""

from itertools import product

import pytest
from pyspark.sql import functions as F

from rulemill.config import MiningConfig
from rulemill.functions import primitives
from rulemill.plans import taxonomy
from rulemill.sequence.patterns import METHODS, SequenceConfig, join_step, mine_sequences, names, prune_step

ROWS = [
    (1, 0, "a"), (1, 0, "b"), (1, 5, "c"), (1, 9, "a"),
    (2, 0, "a"), (2, 2, "b"), (2, 7, "c"), (2, 7, "a"),
    (3, 1, "c"), (3, 4, "a"), (3, 4, "a"), (3, 12, "b"),
]


def _holds(times, p, k, cfg):
    """Whether a sequence, times by item, holds the pattern p = (i1, e1, .., ik, ek): all choices of rows are tried."""
    for chosen in product(*(times.get(p[2 * j], ()) for j in range(k))):
        for j in range(k):
            for i in range(j):
                apart, gap = p[2 * j + 1] - p[2 * i + 1], chosen[j] - chosen[i]
                if apart == 0 and abs(gap) > cfg.window or apart == 1 and not (gap > cfg.min_gap and (cfg.max_gap is None or gap <= cfg.max_gap)):
                    break
            else:
                continue
            break
        else:
            return True
    return False


def brute(rows, times, least, k):
    shapes = {1: [(1,)], 2: [(1, 1), (1, 2)], 3: [(1, 1, 1), (1, 1, 2), (1, 2, 2), (1, 2, 3)]}[k]
    lists = {}
    for sid, t, item in sorted(set(rows)):
        lists.setdefault(sid, {}).setdefault(item, []).append(t)
    out = {}
    for shape in shapes:
        for items in product("abc", repeat=k):
            if all(items[i] < items[i + 1] for i in range(k - 1) if shape[i] == shape[i + 1]):
                p = tuple(x for pair in zip(items, shape, strict=True) for x in pair)
                n = sum(_holds(v, p, k, times) for v in lists.values())
                if n >= least:
                    out[p] = n
    return out


@pytest.mark.parametrize("method", METHODS)
@pytest.mark.parametrize("times", [SequenceConfig(), SequenceConfig(max_gap=5), SequenceConfig(window=2, min_gap=2, max_gap=7)])
def test_methods_equal_brute_force(spark, method, times):
    df = spark.createDataFrame(ROWS, "sid long, t long, item string")
    levels = mine_sequences(df, MiningConfig("0.5", max_len=3), times, method)
    for k in (2, 3):
        got = {tuple(r[c] for c in names(k)): r["cnt"] for r in levels[k - 1].collect()} if len(levels) >= k else {}
        assert got == brute(ROWS, times, 2, k)


def test_time_rules():
    p = ("a", 1, "b", 2)
    assert not _holds({"a": [0], "b": [3]}, p, 2, SequenceConfig(min_gap=3))  # the gap must exceed min_gap
    assert _holds({"a": [0], "b": [3]}, p, 2, SequenceConfig(max_gap=3))  # and may equal max_gap
    assert not _holds({"a": [3], "b": [3]}, p, 2, SequenceConfig())
    assert _holds({"a": [3], "b": [1]}, ("a", 1, "b", 1), 2, SequenceConfig(window=2))
    assert not _holds({"a": [3], "b": [0]}, ("a", 1, "b", 1), 2, SequenceConfig(window=2))


def test_sequence_candidates(spark):
    f2 = spark.createDataFrame([("a", 1, "b", 1), ("b", 1, "c", 2), ("a", 1, "c", 2)], "i1 string, e1 int, i2 string, e2 int")
    joined = join_step(f2, 3)
    assert [tuple(r) for r in joined.collect()] == [("a", 1, "b", 1, "c", 2)]
    assert prune_step(joined, f2, 3).count() == 1
    assert prune_step(joined, f2.where("i1 = 'a' AND i2 = 'b' OR i1 = 'b'"), 3).count() == 0


def test_closure_of_a_diamond_and_a_cycle(spark):
    edges = spark.createDataFrame([("a", "b"), ("a", "c"), ("b", "d"), ("c", "d")], "parent string, child string")
    want = sorted([("a", "b"), ("a", "c"), ("a", "d"), ("b", "d"), ("c", "d")])
    assert sorted(map(tuple, taxonomy.ancestors(edges).collect())) == want == sorted(map(tuple, taxonomy.ancestors_sql(edges).collect()))
    with pytest.raises(ValueError):
        taxonomy.ancestors(spark.createDataFrame([("a", "b"), ("b", "a")], "parent string, child string"))


def test_no_set_holds_an_item_and_its_ancestor(spark):
    edges = spark.createDataFrame([("drink", "soft"), ("soft", "cola"), ("food", "bread")], "parent string, child string")
    rows = spark.createDataFrame([(t, i) for t in range(4) for i in ("cola", "bread")], "tid long, item string")
    sets = {tuple(r["items"]) for r in taxonomy.mine_generalized(rows, edges, MiningConfig("0.5")).itemsets().collect()}
    assert ("bread", "drink") in sets and ("cola", "food") in sets
    assert not any({"cola", "soft"} <= set(s) or {"drink", "soft"} <= set(s) or {"bread", "food"} <= set(s) for s in sets)


def test_primitives(spark):
    df = spark.createDataFrame([(["a", "b", "c"],), ([],), (["x"],)], "items array<string>")
    assert [len(r[0]) for r in df.select(primitives.k_subsets("items", 2)).collect()] == [3, 0, 0]
    assert [len(r[0]) for r in df.select(primitives.proper_subsets("items")).collect()] == [6, 0, 0]
    long = spark.createDataFrame([([str(i) for i in range(30)],)], "items array<string>")
    with pytest.raises(Exception, match="more than 20 items"):  # no array holds so many; proper_subset_rows lists them
        long.select(primitives.proper_subsets("items")).first()
    words = spark.createDataFrame([([7, 1], [3, -1])], "a array<bigint>, b array<bigint>")
    assert words.select(primitives.words_and_count("a", "b")).first()[0] == 3
    ids = {m: sorted(map(tuple, primitives.dense_ids(spark.range(50).select((F.col("id") % 17).alias("v")), "v", m).collect())) for m in ("ranges", "serial")}
    assert ids["ranges"] == ids["serial"] == [(i, i + 1) for i in range(17)]
