"""The relational operators that mining leans on, one registered query each, over the given tables."""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType

from rulemill.functions import primitives
from rulemill.functions.primitives import register
from rulemill.session import scratch_path
from rulemill.sources.views import table, view

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    """Register the decorated function as op_<name>, with its DuckDB SQL."""

    def put(f):
        QUERIES[f"op_{name}"] = f
        if sql:
            ORACLE[f"op_{name}"] = sql
        return f

    return put


def same(name: str, sql: str) -> None:
    """Register a query that both engines understand as it stands, through the SQL interface."""

    def query(s: SparkSession, d: str) -> DataFrame:
        for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
            table(s, d, t).createOrReplaceTempView(t)
        return s.sql(sql)

    add(name, sql)(query)


# --- scans and sinks ------------------------------------------------------------------------------------------------------


@add("scan_parquet_pruned", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_suppkey = 7")
def _(s, d):
    return table(s, d, "lineitem").where("l_suppkey = 7").select("l_orderkey", "l_partkey")


def _round_trip(kind: str, s: SparkSession, d: str) -> DataFrame:
    rows, path = table(s, d, "nation").select("n_nationkey", "n_name", "n_regionkey"), scratch_path(s, f"nation-{kind}")
    if kind == "text":
        rows.select(F.concat_ws("|", "n_nationkey", "n_name", "n_regionkey")).write.text(path)
        part = F.split("value", r"\|")
        return s.read.text(path).select(part[0].cast("int").alias("n_nationkey"), part[1].alias("n_name"), part[2].cast("int").alias("n_regionkey"))
    rows.write.format(kind).save(path)
    return s.read.format(kind).schema(rows.schema).load(path)


for _kind in ("csv", "json", "orc", "text", "parquet"):
    add(f"roundtrip_{_kind}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(partial(_round_trip, _kind))


@add("scratch_bucketed", "SELECT item, count(DISTINCT tid) AS cnt FROM (SELECT l_orderkey AS tid, l_suppkey AS item FROM lineitem) GROUP BY 1")
def _(s, d):
    name = "rulemill_baskets_bucketed"
    s.sql(f"DROP TABLE IF EXISTS {name}")
    view(s, d, "order_supp").distinct().write.bucketBy(8, "tid").sortBy("item").option("path", scratch_path(s, "bucketed")).saveAsTable(name)
    return s.table(name).groupBy("item").agg(F.count("*").alias("cnt"))


@add("sample_hash", "SELECT l_orderkey AS tid, l_suppkey AS item FROM lineitem WHERE l_orderkey % 10 = 3")
def _(s, d):
    return view(s, d, "order_supp").where("tid % 10 = 3")


# --- filters and projection -----------------------------------------------------------------------------------------------

same("filter_range", "SELECT p_partkey FROM part WHERE p_size BETWEEN 10 AND 20")
same("filter_in", "SELECT p_partkey FROM part WHERE p_size IN (1, 5, 9)")
same("filter_like", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%'")
same("filter_null", "SELECT count(*) AS n FROM orders WHERE o_orderdate IS NOT NULL")
same("filter_or", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_suppkey = 3 OR l_partkey = 5")
same("project_expr", "SELECT l_orderkey, l_linenumber, l_linenumber * 2 + 1 AS twice, l_partkey % 7 AS r FROM lineitem")

# --- joins ----------------------------------------------------------------------------------------------------------------

_JOINED = "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1"


def _hinted(hint: str, s: SparkSession, d: str) -> DataFrame:
    part = table(s, d, "part").select("p_partkey", "p_brand").hint(hint)
    return table(s, d, "lineitem").select("l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


for _name, _hint in (("broadcast", "broadcast"), ("merge", "merge"), ("shuffle_hash", "shuffle_hash")):
    add(f"join_{_name}", _JOINED)(partial(_hinted, _hint))

same("join_theta_self", "SELECT a.l_orderkey, a.l_partkey AS p1, b.l_partkey AS p2 FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey")
same("join_cross", "SELECT a.b AS i1, c.b AS i2 FROM (SELECT DISTINCT p_brand AS b FROM part) a CROSS JOIN (SELECT DISTINCT p_brand AS b FROM part) c WHERE a.b < c.b")
same("join_nested_or", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey OR n_nationkey = r_regionkey")
same("join_semi", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
same("join_anti", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
same("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
same("join_right", "SELECT c_custkey, count(o_orderkey) AS n FROM orders RIGHT JOIN customer ON c_custkey = o_custkey GROUP BY c_custkey")
same("join_full", "SELECT n_nationkey, s_suppkey FROM nation FULL JOIN supplier ON n_nationkey = s_suppkey")
same("join_nullsafe", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON nullif(a.n_regionkey, 1) IS NOT DISTINCT FROM nullif(b.n_regionkey, 1)")
@add("join_nullsafe_whole", "SELECT count(*) AS n FROM (SELECT nullif(p_size, 1) AS x FROM part) a JOIN (SELECT nullif(p_size, 1) AS x FROM part) b ON a.x IS NOT DISTINCT FROM b.x")
def _(s, d):
    """All parts: rows of a value are counted first, so the join has a row for each value."""
    a = table(s, d, "part").groupBy(F.expr("nullif(p_size, 1)").alias("x")).agg(F.count("*").alias("n"))
    b = a.select(F.col("x").alias("y"), F.col("n").alias("m"))
    return a.join(b, F.col("x").eqNullSafe(F.col("y"))).agg(F.coalesce(F.sum(F.col("n") * F.col("m")), F.lit(0)).alias("n"))


same("join_star", "SELECT r_name, count(DISTINCT l_orderkey) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")


@add("join_range", "SELECT a.event_id AS error_id, b.event_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'error'")
def _(s, d):
    """Time is cut into hours; an error meets the events of its hour and the next by equality, the rest is a filter."""
    e = table(s, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    hour = 3_600_000_000
    a = e.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", F.col("t").alias("t0"))
    a = a.withColumn("cell", F.explode(F.array(F.floor(F.col("t0") / hour), F.floor(F.col("t0") / hour) + 1)))
    b = e.select("event_id", "user_id", "t", F.floor(F.col("t") / hour).alias("cell"))
    return a.join(b, ["user_id", "cell"]).where((F.col("t") > F.col("t0")) & (F.col("t") <= F.col("t0") + hour)).select("error_id", "event_id")


@add("join_asof", "SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def _(s, d):
    e = table(s, d, "events").where("event_type IN ('purchase', 'view')")
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0))
    return e.select("event_id", "event_type", seen.alias("view_id")).where("event_type = 'purchase'").select("event_id", "view_id")


@add("join_lateral", "WITH b AS (SELECT DISTINCT l_orderkey AS tid, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey) SELECT a.item || ',' || c.item AS subset, count(*) AS n FROM b a JOIN b c ON a.tid = c.tid AND a.item < c.item GROUP BY 1")
def _(s, d):
    register(s)
    primitives.gather(view(s, d, "order_type").distinct(), "tid", "item").createOrReplaceTempView("gathered")
    return s.sql("SELECT subset, count(*) AS n FROM gathered, LATERAL k_subsets(items, 2) GROUP BY subset")


# --- aggregation ----------------------------------------------------------------------------------------------------------

same("agg_basic", "SELECT l_suppkey, count(*) AS n, min(l_partkey) AS lo, max(l_partkey) AS hi FROM lineitem GROUP BY l_suppkey")
same("agg_having", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey HAVING count(*) > 20")
same("agg_distinct", "SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_orderkey) AS orders FROM lineitem")
same("agg_two_level", "SELECT n, count(*) AS orders FROM (SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY l_orderkey) x GROUP BY n")
_STAR = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
same("agg_cube", f"SELECT r_name, c_mktsegment, grouping(r_name) AS g1, grouping(c_mktsegment) AS g2, count(*) AS n {_STAR} GROUP BY CUBE (r_name, c_mktsegment)")
same("agg_rollup", f"SELECT r_name, n_name, count(*) AS n {_STAR} GROUP BY ROLLUP (r_name, n_name)")
same("agg_grouping_sets", f"SELECT r_name, c_mktsegment, count(*) AS n {_STAR} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")


@add("agg_collect", "SELECT l_orderkey, string_agg(p, ',' ORDER BY p) AS parts FROM (SELECT DISTINCT l_orderkey, l_partkey::VARCHAR AS p FROM lineitem) GROUP BY 1")
def _(s, d):
    found = F.sort_array(F.collect_set(F.col("l_partkey").cast("string")))
    return table(s, d, "lineitem").groupBy("l_orderkey").agg(F.array_join(found, ",").alias("parts"))


@add("agg_bitor", "SELECT l_suppkey AS item, count(DISTINCT l_orderkey) AS cnt FROM lineitem GROUP BY 1")
def _(s, d):
    bit = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("tid", F.lit(64)).cast("int"))
    words = view(s, d, "order_supp").groupBy("item", F.floor(F.col("tid") / 64).alias("w")).agg(F.bit_or(bit).alias("bits"))
    return words.groupBy("item").agg(F.sum(F.bit_count("bits")).cast("bigint").alias("cnt"))


@add("agg_bitmap", "SELECT l_suppkey AS item, count(DISTINCT l_orderkey) AS cnt FROM lineitem GROUP BY 1")
def _(s, d):
    maps = view(s, d, "order_supp").groupBy("item", F.bitmap_bucket_number("tid").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("tid")).alias("m"))
    return maps.groupBy("item").agg(F.sum(F.bitmap_count("m")).alias("cnt"))


_CLOSE = "SELECT true AS close"


def _approximate(found, exact, s: SparkSession, d: str) -> DataFrame:
    """Whether an estimate lies within a tenth of the exact value."""
    rows = table(s, d, "lineitem").agg(found.cast("double").alias("a"), exact.cast("double").alias("b"))
    return rows.select((F.abs(F.col("a") - F.col("b")) <= 0.1 * F.col("b")).alias("close"))


_PARTS = lambda: F.countDistinct("l_partkey")
for _name, _make in {
    "distinct": lambda: F.approx_count_distinct("l_partkey", 0.02),
    "hll": lambda: F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", F.lit(14))),
    "theta": lambda: F.theta_sketch_estimate(F.theta_sketch_agg("l_partkey")),
}.items():
    add(f"agg_approx_{_name}", _CLOSE)(lambda s, d, m=_make: _approximate(m(), _PARTS(), s, d))
add("agg_approx_percentile", _CLOSE)(lambda s, d: _approximate(F.percentile_approx("l_partkey", 0.5, 10_000), F.percentile("l_partkey", F.lit(0.5)), s, d))


@add("agg_approx_topk", _CLOSE)
def _(s, d):
    """Whether the estimated counts of the five items are within a tenth of their own, and none of the others has a tenth more than the least of them."""
    lines = table(s, d, "lineitem")
    found = lines.agg(F.expr("approx_top_k(l_suppkey, 5)").alias("t")).select(F.inline("t"))
    exact = lines.groupBy("l_suppkey").agg(F.count("*").alias("n"))
    both = exact.join(F.broadcast(found), F.col("item") == F.col("l_suppkey"), "left")
    own, rest = F.abs(F.col("count") - F.col("n")) <= 0.1 * F.col("n"), F.max(F.when(F.col("item").isNull(), F.col("n")))
    return both.agg((F.bool_and(own) & (F.coalesce(rest, F.lit(0)) <= 1.1 * F.min("count"))).alias("close"))


@add("agg_approx_cms", _CLOSE)
def _(s, d):
    """Whether the sketch estimates the count of each of the five most frequent items as no less than it is, and no more than the error bound above it."""
    lines, error = table(s, d, "lineitem"), 0.01
    raw, rows = lines.agg(F.count_min_sketch("l_suppkey", F.lit(error), F.lit(0.95), F.lit(7)), F.count("*")).first()
    sketch = s._jvm.org.apache.spark.util.sketch.CountMinSketch.readFrom(bytes(raw))
    top = lines.groupBy("l_suppkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_suppkey").limit(5).collect()
    return s.createDataFrame([(all(r["n"] <= sketch.estimateCount(r["l_suppkey"]) <= r["n"] + error * rows for r in top),)], "close boolean")


@add("pivot", "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")
def _(s, d):
    e = table(s, d, "events").select(F.date_format("ts", "yyyy-MM-dd").alias("day"), "event_type")
    return e.groupBy("day").pivot("event_type", ["view", "purchase"]).count().na.fill(0)


@add("unpivot", "SELECT p_partkey, 'brand' AS kind, p_brand AS item FROM part UNION ALL SELECT p_partkey, 'type', p_type FROM part")
def _(s, d):
    p = table(s, d, "part").select("p_partkey", F.col("p_brand").alias("brand"), F.col("p_type").alias("type"))
    return p.unpivot("p_partkey", ["brand", "type"], "kind", "item")


# --- windows, sorting, sets -----------------------------------------------------------------------------------------------

for _f in ("rank()", "dense_rank()", "row_number()", "ntile(4)", "percent_rank()", "cume_dist()"):
    same(f"win_{_f.split('(')[0]}", f"SELECT o_orderkey, {_f} OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS r FROM orders")
for _f, _e in {"lag": "lag(event_id)", "lead": "lead(event_id)", "first": "first_value(event_id)", "last": "last_value(event_id)", "nth": "nth_value(event_id, 2)"}.items():
    same(f"win_{_f}", f"SELECT event_id, {_e} OVER (PARTITION BY user_id ORDER BY ts, event_id) AS r FROM events")
same("win_rows_frame", "SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS r FROM events")


@add("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS r FROM events")
def _(s, d):
    e = table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("t").rangeBetween(-3_600_000_000, 0)).alias("r"))


same("sort_topk", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey ORDER BY n DESC, l_partkey LIMIT 10")
same("group_topk", "SELECT * FROM (SELECT l_suppkey, l_partkey, n, row_number() OVER (PARTITION BY l_suppkey ORDER BY n DESC, l_partkey) AS r FROM (SELECT l_suppkey, l_partkey, count(*) AS n FROM lineitem GROUP BY l_suppkey, l_partkey) x) y WHERE r <= 3")
_A, _Z = "SELECT p_brand AS x FROM part WHERE p_size < 20", "SELECT p_brand AS x FROM part WHERE p_size > 30"
for _name, _word in {"union": "UNION", "unionall": "UNION ALL", "intersect": "INTERSECT", "intersectall": "INTERSECT ALL", "except": "EXCEPT", "exceptall": "EXCEPT ALL"}.items():
    same(f"set_{_name}", f"{_A} {_word} {_Z}")
same("cte_recursive", "WITH RECURSIVE up(parent, child) AS (SELECT CAST(n_regionkey + 100 AS BIGINT), CAST(n_nationkey AS BIGINT) FROM nation UNION ALL SELECT up.parent, CAST(s_suppkey + 1000 AS BIGINT) FROM up JOIN supplier ON up.child = s_nationkey) SELECT parent, child FROM up")
same("subquery_scalar", "SELECT count(*) AS n FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)")
same("subquery_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
same("subquery_in", "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_suppkey = 1)")
same("subquery_correlated", "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")

# --- functions ------------------------------------------------------------------------------------------------------------

same("fn_string", "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, trim(p_name) AS t, lpad(p_brand, 12, '*') AS l, levenshtein(p_brand, 'Brand#11') AS e FROM part")
same("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m FROM orders")
same("fn_math", "SELECT p_partkey, p_partkey * (p_partkey - 1) % 97 AS c, abs(p_size - 25) AS a, sign(p_size - 25)::INT AS g FROM part")
same("fn_bit", "SELECT p_partkey, p_partkey & 255 AS low, bit_count(p_partkey)::INT AS ones FROM part")
same("fn_null", "SELECT p_partkey, coalesce(nullif(p_size, 1), -1) AS a, CASE WHEN p_size > 25 THEN 'large' ELSE 'small' END AS b FROM part")


@add("fn_array", "SELECT doc_id, len(list_distinct(string_split(text, ' ')))::INT AS n, string_split(text, ' ')[1] AS first FROM documents")
def _(s, d):
    w = F.split("text", " ")
    return table(s, d, "documents").select("doc_id", F.size(F.array_distinct(w)).alias("n"), w[0].alias("first"))


@add("fn_hof", "SELECT doc_id, len(list_filter(string_split(text, ' '), lambda x: length(x) > 5))::INT AS long_words, coalesce(list_sum(list_transform(string_split(text, ' '), lambda x: length(x))), 0)::BIGINT AS chars FROM documents")
def _(s, d):
    w = F.split("text", " ")
    return table(s, d, "documents").select("doc_id", F.size(F.filter(w, lambda x: F.length(x) > 5)).alias("long_words"), F.aggregate(F.transform(w, F.length), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("chars"))


@add("fn_json", "SELECT event_id, (props->>'k')::BIGINT AS k FROM events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@add("fn_map", "SELECT event_id, (props->>'k')::BIGINT AS k, len(json_keys(props))::INT AS n FROM events")
def _(s, d):
    m = F.from_json("props", "map<string,bigint>")
    return table(s, d, "events").select("event_id", m["k"].alias("k"), F.size(F.map_keys(m)).alias("n"))


# --- user functions -------------------------------------------------------------------------------------------------------

_LEN = "SELECT p_partkey, length(p_name)::BIGINT AS n FROM part"


@add("udf_scalar", _LEN)
def _(s, d):
    return table(s, d, "part").select("p_partkey", F.udf(lambda x: len(x), "bigint")("p_name").alias("n"))


@add("udf_arrow", _LEN)
def _(s, d):
    return table(s, d, "part").select("p_partkey", F.udf(lambda x: len(x), "bigint", useArrow=True)("p_name").alias("n"))


@F.pandas_udf(LongType())
def _lengths(x: pd.Series) -> pd.Series:
    return x.str.len()


@F.pandas_udf(DoubleType())
def _mean(x: pd.Series) -> float:
    return float(x.mean())


add("udf_pandas", _LEN)(lambda s, d: table(s, d, "part").select("p_partkey", _lengths("p_name").alias("n")))
add("udaf", "SELECT p_brand, round(avg(p_size), 6) AS m FROM part GROUP BY 1")(lambda s, d: table(s, d, "part").groupBy("p_brand").agg(F.round(_mean("p_size"), 6).alias("m")))
_PAIRS = "WITH b AS (SELECT DISTINCT l_orderkey AS tid, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey)"


def _typed(s: SparkSession, d: str) -> None:
    register(s)
    view(s, d, "order_type").distinct().createOrReplaceTempView("typed")


@add("udtf_subsets", f"{_PAIRS} SELECT a.item AS i1, c.item AS i2, count(*) AS n FROM b a JOIN b c ON a.tid = c.tid AND a.item < c.item GROUP BY 1, 2")
def _(s, d):
    _typed(s, d)
    return s.sql("SELECT i1, i2, count(*) AS n FROM gather_pairs(TABLE(typed) PARTITION BY tid ORDER BY item) GROUP BY i1, i2")


@add("udtf_gather", f"{_PAIRS} SELECT tid, string_agg(item, ',' ORDER BY item) AS items FROM b GROUP BY 1")
def _(s, d):
    _typed(s, d)
    return s.sql("SELECT * FROM gather_items(TABLE(typed) PARTITION BY tid ORDER BY item)")


@add("udtf_rulegen", f"{_PAIRS}, g AS (SELECT tid, list(item ORDER BY item) AS l FROM b GROUP BY 1) SELECT count(*) AS n FROM g, LATERAL (SELECT unnest(range(1, (1 << len(l)) - 1)) AS m)")
def _(s, d):
    register(s)
    primitives.gather(view(s, d, "order_type").distinct(), "tid", "item").createOrReplaceTempView("gathered")
    return s.sql("SELECT count(*) AS n FROM gathered, LATERAL proper_subsets(items)")


@add("udtf_serialids", "SELECT l_suppkey AS value, row_number() OVER (ORDER BY l_suppkey) AS id FROM (SELECT DISTINCT l_suppkey FROM lineitem)")
def _(s, d):
    register(s)
    view(s, d, "order_supp").select(F.col("item").alias("value")).distinct().createOrReplaceTempView("to_number")
    return s.sql("SELECT * FROM serial_ids(TABLE(to_number) WITH SINGLE PARTITION ORDER BY value)")


@add("grouped_map", "SELECT p_brand, count(*) AS n, max(p_size) AS m FROM part GROUP BY 1")
def _(s, d):
    def largest(t: pa.Table) -> pa.Table:
        sizes = t.column("p_size").to_pylist()
        return pa.table({"p_brand": pa.array([t.column("p_brand")[0].as_py()]), "n": pa.array([len(sizes)], pa.int64()), "m": pa.array([max(sizes)], pa.int32())})

    return table(s, d, "part").select("p_brand", F.col("p_size").cast("int").alias("p_size")).groupBy("p_brand").applyInArrow(largest, "p_brand string, n bigint, m int")


@add("cogroup", "SELECT n_nationkey AS k, (SELECT count(*) FROM supplier WHERE s_nationkey = n_nationkey) AS s, (SELECT count(*) FROM customer WHERE c_nationkey = n_nationkey) AS c FROM nation")
def _(s, d):
    def both(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"k": [key[0]], "s": [len(a)], "c": [len(b)]})

    nations = table(s, d, "nation").select(F.col("n_nationkey").cast("int").alias("k"))
    a = table(s, d, "supplier").select(F.col("s_nationkey").cast("int").alias("k"))
    b = table(s, d, "customer").select(F.col("c_nationkey").cast("int").alias("k"))
    found = a.groupBy("k").cogroup(b.groupBy("k")).applyInPandas(both, "k int, s bigint, c bigint")
    return nations.join(found, "k", "left").na.fill(0, ["s", "c"])


@add("map_arrow", "SELECT count(*) AS n FROM lineitem WHERE l_partkey % 2 = 0")
def _(s, d):
    def even(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([sum(x % 2 == 0 for x in b.column(0).to_pylist())], pa.int64())], ["n"])

    return table(s, d, "lineitem").select("l_partkey").mapInArrow(even, "n bigint").agg(F.sum("n").alias("n"))


@add("sql_script", "SELECT count(*) AS n FROM nation WHERE n_regionkey < 5")
def _(s, d):
    """Regions are counted one after another."""
    table(s, d, "nation").createOrReplaceTempView("nation")
    step = "SET n = n + (SELECT count(*) FROM nation WHERE n_regionkey = k); SET k = k + 1;"
    return s.sql(f"BEGIN DECLARE n BIGINT = 0; DECLARE k INT = 0; WHILE k < 5 DO {step} END WHILE; SELECT n AS n; END")


@add("sql_table_function", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_suppkey = 4")
def _(s, d):
    table(s, d, "lineitem").createOrReplaceTempView("lineitem")
    s.sql("CREATE OR REPLACE TEMPORARY FUNCTION lines_of(k BIGINT) RETURNS TABLE(l_orderkey BIGINT, l_partkey BIGINT) RETURN SELECT l_orderkey, l_partkey FROM lineitem WHERE l_suppkey = k")
    return s.sql("SELECT * FROM lines_of(4)")
