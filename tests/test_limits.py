"""Nothing is lost beyond a size: long sets, deep taxonomies, many candidates, baskets that span batches; and nothing is left behind."""

import os
from itertools import combinations

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from test_mining import brute, found, frame, random_rows
from test_sequences import ROWS

from rulemill.config import MiningConfig
from rulemill.counting import COUNTERS, EnumerateFiltered
from rulemill.counting.base import Prepared
from rulemill.counting.enumerating import _sparse_kernel, _triangle_kernel
from rulemill.counting.relational import _walk
from rulemill.coupling.kernels import COUPLINGS, baskets_of, mine_cursor, mine_in_engine
from rulemill.functions import primitives
from rulemill.model import Baskets
from rulemill.operators.mining_queries import ORACLE, QUERIES
from rulemill.plans import taxonomy
from rulemill.plans.adaptive import Adaptive
from rulemill.plans.costs import UnitCosts
from rulemill.plans.metrics import data_passes
from rulemill.plans.mining import mine
from rulemill.plans.rules import rules_by_subsets
from rulemill.plans.sampling import mine_by_sample
from rulemill.sequence.patterns import METHODS, SequenceConfig, mine_sequences
from rulemill.streaming.queries import QUERIES as STREAMS
from rulemill.streaming.queries import add_pairs, finish


def test_rules_of_a_set_of_21_items(spark):
    whole = [f"i{j:02}" for j in range(21)]
    sets = [(whole, 10)] + [([x], 12) for x in whole] + [([y for y in whole if y != x], 11) for x in whole]
    itemsets = spark.createDataFrame([(s, len(s), c, c / 20) for s, c in sets], "items array<string>, k int, cnt long, support double")
    rules = rules_by_subsets(itemsets.where("k in (1, 21) OR items[0] = 'i00'"), MiningConfig(min_confidence="0.5")).where("size(antecedent) + size(consequent) = 21")
    got = {tuple(r["antecedent"]) for r in rules.collect()}
    assert got == {(x,) for x in whole} | {tuple(y for y in whole if y != x) for x in whole[1:]}


def test_all_proper_subsets_as_rows(spark):
    df = spark.createDataFrame([(list("abcd"),), (["x"],), ([],), ([str(n) for n in range(16)],)], "items array<string>")
    rows = primitives.proper_subset_rows(df, "items", "s")
    assert {tuple(r["s"]) for r in rows.where("size(items) = 4").collect()} == {c for k in (1, 2, 3) for c in combinations("abcd", k)}
    assert rows.where("size(items) = 16").select(F.countDistinct("s")).first()[0] == 2**16 - 2 and rows.where("size(items) < 4").isEmpty()
    with pytest.raises(Exception, match="more than 60 items"):
        primitives.proper_subset_rows(spark.createDataFrame([([str(n) for n in range(61)],)], "items array<string>"), "items", "s").limit(1).collect()


def test_k_subset_rows_equal_combinations(spark):
    df = spark.createDataFrame([(1, list("abcde")), (2, ["a"]), (3, [])], "tid long, items array<string>")
    for k in (1, 2, 3, 5):
        got = sorted(tuple(r) for r in primitives.k_subset_rows(df, "items", k, ("tid",)).collect())
        assert got == sorted((t, *c) for t, items in ((1, "abcde"), (2, "a")) for c in combinations(items, k))


def test_closure_of_200_levels_and_of_a_long_cycle(spark):
    chain = spark.createDataFrame([(f"n{i:03}", f"n{i + 1:03}") for i in range(200)], "parent string, child string")
    assert taxonomy.ancestors(chain).count() == 201 * 200 // 2
    with pytest.raises(ValueError):
        taxonomy.ancestors(chain.unionByName(spark.createDataFrame([("n200", "n000")], "parent string, child string")))


@pytest.mark.parametrize("limit, edges", [("RowLimit", [("r", f"n{i:03}") for i in range(100)]), ("LevelLimit", [(f"n{i}", f"n{i + 1}") for i in range(6)])])
def test_recursive_closure_goes_beyond_the_limits_of_the_session(spark, limit, edges):
    key = f"spark.sql.cteRecursion{limit}"
    before = spark.conf.get(key)
    spark.conf.set(key, "3")
    try:
        edges = spark.createDataFrame(edges, "parent string, child string")
        assert sorted(map(tuple, taxonomy.ancestors_sql(edges).collect())) == sorted(map(tuple, taxonomy.ancestors(edges).collect()))
        assert spark.conf.get(key) == "3"
    finally:
        spark.conf.set(key, before)


@pytest.mark.parametrize("edges", [[("a", "a")], [("a", "b"), ("b", "a")], [("z", "a"), ("a", "b"), ("b", "c"), ("c", "a")]])
def test_recursive_closure_of_a_cycle_is_an_error(spark, edges):
    with pytest.raises(Exception, match="has a cycle"):
        taxonomy.ancestors_sql(spark.createDataFrame(edges, "parent string, child string"))


def test_level_loops_have_no_cap():
    cfg = MiningConfig()
    assert cfg.max_len is None and [k for k, _ in zip(cfg.lengths(), range(100), strict=False)][-1] == 101


@pytest.mark.parametrize("run", [
    lambda b, cfg: mine(b, cfg, COUNTERS["enumerate_filtered"]()), lambda b, cfg: mine(b, cfg, COUNTERS["enumerate_filtered"](approximate=True)),
    lambda b, cfg: mine_in_engine(b, cfg), lambda b, cfg: mine_in_engine(b, cfg, "tidlist"), COUPLINGS["cached"], COUPLINGS["rowudf"],
])
def test_candidates_beyond_one_part_are_counted_in_several(spark, monkeypatch, run):
    monkeypatch.setattr(EnumerateFiltered, "PART", 7)
    rows, cfg = random_rows(5), MiningConfig("0.1")
    result = run(Baskets.of(frame(spark, rows)), cfg)
    assert found(result) == brute(rows, cfg.least_count(40)) and data_passes(result) > len(result.passes)


def test_sparse_tally_equals_the_triangle():
    rng = np.random.default_rng(0)
    lists = [sorted(rng.choice(50, rng.integers(0, 20), replace=False) + 1) for _ in range(60)]
    batch = pa.RecordBatch.from_arrays([pa.array(lists, pa.list_(pa.int32()))], ["items"])

    def counted(kernel):
        out = {}
        for b in kernel(iter([batch])):
            for i, j, c in zip(*(x.to_pylist() for x in b.columns), strict=True):
                out[i, j] = out.get((i, j), 0) + c
        return out

    assert counted(_sparse_kernel(50, 30)) == counted(_sparse_kernel(50, 10**6)) == counted(_triangle_kernel(50))


@pytest.mark.parametrize("coupling", COUPLINGS)
def test_sampling_through_couplings_is_exact(spark, coupling):
    rows, cfg = random_rows(12, 120), MiningConfig("0.3")
    result = mine_by_sample(Baskets.of(frame(spark, rows)), cfg, 30, coupling=coupling)
    assert found(result) == brute(rows, cfg.least_count(120))
    assert coupling == "sql" or data_passes(result) == len(result.passes)  # sets of all lengths in one scan


@pytest.mark.parametrize("strategy", [c for c in COUNTERS if c != "enumerate_filtered"])
def test_candidates_can_be_part_of_the_counting_query(spark, strategy):
    rows, cfg = random_rows(6), MiningConfig("0.25")
    assert found(mine(Baskets.of(frame(spark, rows)), cfg, strategy, store_candidates=False)) == brute(rows, cfg.least_count(40))


def test_a_run_leaves_only_its_levels(spark):
    from rulemill.session import scratch_path

    folder = os.path.dirname(scratch_path(spark, "x"))
    before = set(os.listdir(folder)) if os.path.isdir(folder) else set()
    mine(Baskets.of(frame(spark, random_rows(3))), MiningConfig("0.25"), "stored_baskets")
    assert {n.rsplit("-", 1)[0] for n in set(os.listdir(folder)) - before} <= {"level", "codes"}


def test_choice_follows_the_costs(spark):
    rows, cfg = random_rows(7), MiningConfig("0.25")
    for units, want in ((UnitCosts(intersect=1e9), "enumerate"), (UnitCosts(emit=1e9, group_inside=1e9), "tidlist")):
        result = mine(Baskets.of(frame(spark, rows)), cfg, Adaptive(units))
        assert found(result) == brute(rows, cfg.least_count(40)) and all(c["chosen"].startswith(want) for c in result.choices)


@pytest.mark.parametrize("method", METHODS)
def test_patterns_of_four_items_and_items_of_any_type(spark, method):
    rows = [(sid, t, ord(item)) for sid, t, item in ROWS] + [(sid, t, item) for sid in (4, 5) for t, item in enumerate((97, 98, 99, 97))]
    levels = mine_sequences(spark.createDataFrame(rows, "sid long, t long, item int"), MiningConfig("0.3"), SequenceConfig(), method)
    four = {tuple(r) for r in levels[3].collect()}
    assert (97, 1, 98, 2, 99, 3, 97, 4, 2) in four and (97, 1, 98, 1, 99, 2, 97, 3, 2) not in four


def test_sids_of_any_type(spark):
    rows = [(f"s{sid}", t, item) for sid, t, item in ROWS]
    got = mine_sequences(spark.createDataFrame(rows, "sid string, t long, item string"), MiningConfig("0.5"), SequenceConfig(max_gap=5), "slist")
    want = mine_sequences(spark.createDataFrame(ROWS, "sid long, t long, item string"), MiningConfig("0.5"), SequenceConfig(max_gap=5), "occurrences")
    assert [sorted(map(tuple, f.collect())) for f in got] == [sorted(map(tuple, f.collect())) for f in want]


def test_baskets_that_span_batches_lose_no_pair(spark, tmp_path):
    path = str(tmp_path)
    spark.createDataFrame([], "tid bigint, item string").write.parquet(f"{path}/baskets/batch=-1")
    batches = [[(1, "a"), (2, "a"), (2, "b")], [(1, "b"), (2, "a"), (2, "c")], [(1, "a"), (3, "a")]]
    for n, rows in enumerate(batches):
        for _ in range(2):  # a batch that is run again replaces what it wrote
            add_pairs(spark.createDataFrame(rows, "tid long, item string"), n, path)
    got = spark.read.schema("i1 string, i2 string, cnt bigint").parquet(f"{path}/pairs").groupBy("i1", "i2").agg(F.sum("cnt")).collect()
    assert {tuple(r) for r in got} == {("a", "b", 2), ("a", "c", 1), ("b", "c", 1)}


def test_measures_of_a_run(spark):
    from rulemill.plans.metrics import itemsets_counted, sampling_floor, space_model, timeline

    b = Baskets.of(frame(spark, random_rows(9)))
    result = COUPLINGS["cached"](b, MiningConfig("0.2"))
    steps = timeline(result)
    assert [s["pass"] for s in steps] == ["prepare", *(p.k for p in result.passes)] and all(s["count"] > 0 for s in steps)
    assert itemsets_counted(result) == sum(p.n_candidates or 0 for p in result.passes) > 0 and data_passes(result) == len(result.passes)
    assert sampling_floor(result) == max(p.s_count for p in result.passes)
    assert result.written["cached-baskets"] > 0 and result.written["source"] > 0
    assert space_model(10, 4, 3) == {"sorted_rows": 20, "cached_copy": 14, "tid_lists": 13}


def test_complete_streams_leave_nothing_with_the_driver_and_keep_the_last_result(spark, sf, tmp_path):
    before = {t.name for t in spark.catalog.listTables()}
    assert STREAMS["stream_session"](spark, sf).agg(F.sum("n")).first()[0] == spark.read.parquet(f"{sf}/events.parquet").count()
    assert {t.name for t in spark.catalog.listTables()} == before
    spark.range(6).repartition(3).write.parquet(f"{tmp_path}/in")
    counts = spark.readStream.schema("id bigint").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in").groupBy((F.col("id") % 2).alias("odd")).count()
    assert sorted(map(tuple, finish(counts, "complete").collect())) == [(0, 3), (1, 3)]
    spark.range(0).write.parquet(f"{tmp_path}/none")
    assert finish(spark.readStream.schema("id bigint").parquet(f"{tmp_path}/none").groupBy("id").count(), "complete").isEmpty()


def copied(rows, times):
    """Each basket so many times, under tids of its own."""
    return [(t * times + j, i) for t, i in rows if t is not None for j in range(times)]


@pytest.mark.parametrize("order", ["first", "last", "fewer"])
def test_candidates_of_a_multiway_join_come_where_they_make_fewer_rows(spark, order):
    rows, cfg = copied(random_rows(6), 3), MiningConfig("0.1")
    counter = COUNTERS["multiway_join"](order=order)
    assert found(mine(Baskets.of(frame(spark, rows)), cfg, counter)) == brute(rows, cfg.least_count(120))
    codes = spark.createDataFrame([(t, i) for t in range(50) for i in range(1 + t % 2, 5 + t % 2)], "tid long, i int")
    p, triples = Prepared(codes, 50, 5, cfg), spark.createDataFrame(list(combinations(range(1, 6), 3)), "i1 int, i2 int, i3 int")
    assert counter.candidates_last(p, 3, triples.where("i1 = 9")) == (order == "last") and p.folded().count() == 2
    assert counter.candidates_last(p, 3, triples) == (order != "first")


def test_double_group_meets_equal_baskets_once(spark, monkeypatch):
    monkeypatch.setattr(COUNTERS["double_group"], "MATCHES", 10)
    rows, cfg = copied(random_rows(7), 3), MiningConfig("0.1")
    for how in ("explode", "literal"):
        result = mine(Baskets.of(frame(spark, rows)), cfg, COUNTERS["double_group"](how))
        assert found(result) == brute(rows, cfg.least_count(120)) and result.written["folded-baskets"] > 0
    p = Prepared(spark.createDataFrame([(t, i) for t in range(50) for i in (1, 2, 3)], "tid long, i int"), 50, 3, cfg)
    counted = COUNTERS["double_group"]().count(p, 3, spark.createDataFrame([(1, 2, 3), (1, 2, 4)], "i1 int, i2 int, i3 int"), 2)
    assert [tuple(r) for r in counted.collect()] == [(1, 2, 3, 50)] and p.folded().count() == 1
    assert "SortMergeJoin" not in (plan := counted._jdf.queryExecution().executedPlan().toString()) and plan.count("Window") == 0


def test_row_walk_keeps_its_state_over_batches_and_walks_in_parts(spark, monkeypatch):
    monkeypatch.setattr(COUNTERS["row_walk"], "PART", 7)
    rows, cfg = copied(random_rows(8), 3), MiningConfig("0.1")
    result = mine(Baskets.of(frame(spark, rows)), cfg, "row_walk")
    assert found(result) == brute(rows, cfg.least_count(120)) and data_passes(result) > len(result.passes)
    walked = [(0, 1, 5), (1, 2, 5), (2, 4, 5), (0, 2, 1), (1, 3, 1), (0, 1, 2), (1, 3, 2), (2, 4, 2)]  # baskets 1 2 4, 2 3 and 1 3 4 of weights 5, 1 and 2
    for cut in range(len(walked) + 1):
        batches = [pa.RecordBatch.from_pylist([dict(zip(("place", "i", "w"), r, strict=True)) for r in part], pa.schema([("place", pa.int32()), ("i", pa.int32()), ("w", pa.int64())])) for part in (walked[:cut], walked[cut:])]
        (out,) = _walk([(1, 2), (1, 4), (2, 3), (3, 5)], 2)(iter(batches))
        assert [tuple(r.values()) for r in out.to_pylist()] == [(1, 2, 5), (1, 4, 7), (2, 3, 1)]


def test_cursor_has_no_limit_of_its_own_and_reads_a_row_for_each_content(spark):
    rows, cfg = copied(random_rows(9), 3), MiningConfig("0.1")
    assert found(mine_cursor(Baskets.of(frame(spark, rows)), cfg)) == brute(rows, cfg.least_count(120))
    many = spark.range(1_000_000).select(F.col("id").alias("tid"), F.explode(F.array(F.lit("a"), F.lit("b"), F.concat(F.lit("c"), F.col("id") % 2))).alias("item"))
    assert sorted(baskets_of(many)) == [(["a", "b", "c0"], 500_000), (["a", "b", "c1"], 500_000)]
    want = {("a",): 1_000_000, ("b",): 1_000_000, ("a", "b"): 1_000_000}
    assert found(mine_cursor(Baskets.of(many), MiningConfig("0.5"))) == want  # 3,000,000 rows


def test_sample_of_a_cursor_verifies_baskets_by_weight(spark):
    rows, cfg = copied(random_rows(10), 5), MiningConfig("0.1")
    got = mine_by_sample(Baskets.of(frame(spark, rows)), cfg, 30, coupling="cursor")
    assert found(got) == brute(rows, cfg.least_count(200))
    many = spark.range(1_000_000).select(F.col("id").alias("tid"), F.explode(F.array(F.lit("a"), F.lit("b"), F.lit("c"))).alias("item"))
    assert found(mine_by_sample(Baskets.of(many), MiningConfig("0.5"), 70, coupling="cursor")) == {s: 1_000_000 for k in (1, 2, 3) for s in combinations("abc", k)}  # a sample of 2,100,000 rows


def test_cost_profile_without_a_frequent_item_equals_its_sql(spark, tmp_path):
    spark.range(20).selectExpr("id AS l_orderkey", "0L AS l_partkey", "id AS l_suppkey").write.parquet(f"{tmp_path}/sf/lineitem.parquet")
    spark.range(20).selectExpr("id AS o_orderkey", "id AS o_custkey", "date'1995-01-01' AS o_orderdate").write.parquet(f"{tmp_path}/sf/orders.parquet")
    con = duckdb.connect()
    for t in ("lineitem", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/sf/{t}.parquet/*.parquet'")
    want = con.execute(ORACLE["cost_profile_cust_supp"]).fetchone()
    got = tuple(QUERIES["cost_profile_cust_supp"](spark, f"{tmp_path}/sf").first())
    assert got[3] == 0 and str(got) == str(want)
