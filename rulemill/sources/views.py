"""Basket views over the given tables, and the same views as DuckDB SQL for checking."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lines(spark, d, *columns):
    return table(spark, d, "lineitem").select(*columns)


def _parts(spark, d, column):
    return table(spark, d, "part").select("p_partkey", F.col(column).alias("item"))


def _of_part(column: str):
    def view(spark: SparkSession, d: str) -> DataFrame:
        rows = _lines(spark, d, F.col("l_orderkey").alias("tid"), "l_partkey")
        return rows.join(_parts(spark, d, column), F.col("l_partkey") == F.col("p_partkey")).select("tid", "item")

    return view


def _direct(item: str):
    return lambda spark, d: _lines(spark, d, F.col("l_orderkey").alias("tid"), F.col(item).alias("item"))


def _of_customer(item, tid=None):
    def view(spark: SparkSession, d: str) -> DataFrame:
        orders = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
        rows = _lines(spark, d, "l_orderkey", "l_partkey", "l_suppkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        rows = rows.withColumn("tid", F.col("o_custkey") if tid is None else tid())
        if item == "l_suppkey":
            return rows.select("tid", F.col("l_suppkey").alias("item"))
        return rows.join(_parts(spark, d, item), F.col("l_partkey") == F.col("p_partkey")).select("tid", "item")

    return view


def words(text):
    return F.filter(F.split(F.lower(text), "[^a-z]+"), lambda x: x != "")


def _document_words(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").select(F.col("doc_id").alias("tid"), F.explode(words(F.col("text"))).alias("item"))


def _user_days(spark: SparkSession, d: str) -> DataFrame:
    day = F.date_format("ts", "yyyy-MM-dd")
    return table(spark, d, "events").select(F.concat_ws("_", F.col("user_id").cast("string"), day).alias("tid"), F.col("event_type").alias("item"))


@dataclass(frozen=True)
class View:
    """spark: (session, folder) to rows (tid, item); sql: the same in DuckDB; support: of the standard check; width: its longest set."""

    spark: Callable[[SparkSession, str], DataFrame]
    sql: str
    support: str
    width: int


_LP = "SELECT l_orderkey AS tid, {c} AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
_WORDS = "list_filter(regexp_split_to_array(lower(text), '[^a-z]+'), lambda x: x <> '')"
VIEWS: dict[str, View] = {
    "order_part": View(_direct("l_partkey"), "SELECT l_orderkey AS tid, l_partkey AS item FROM lineitem", "0.0001", 3),
    "order_supp": View(_direct("l_suppkey"), "SELECT l_orderkey AS tid, l_suppkey AS item FROM lineitem", "0.001", 2),
    "order_brand": View(_of_part("p_brand"), _LP.format(c="p_brand"), "0.005", 3),
    "order_type": View(_of_part("p_type"), _LP.format(c="p_type"), "0.05", 4),
    "cust_supp": View(_of_customer("l_suppkey"), "SELECT o_custkey AS tid, l_suppkey AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "0.1", 2),
    "cust_brand": View(_of_customer("p_brand"), "SELECT o_custkey AS tid, p_brand AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey", "0.65", 2),
    "custyear_brand": View(
        _of_customer("p_brand", lambda: F.concat_ws("_", F.col("o_custkey").cast("string"), F.year("o_orderdate").cast("string"))),
        "SELECT o_custkey || '_' || year(o_orderdate) AS tid, p_brand AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey", "0.02", 3,
    ),
    "userday_event": View(_user_days, "SELECT user_id || '_' || strftime(ts, '%Y-%m-%d') AS tid, event_type AS item FROM events", "0.05", 3),
    "doc_word": View(_document_words, f"SELECT doc_id AS tid, unnest({_WORDS}) AS item FROM documents", "0.4", 7),
}


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return VIEWS[name].spark(spark, sf_dir)


def longer_baskets(lines: DataFrame, merged: int) -> DataFrame:
    """Baskets of `merged` consecutive orders: length grows while rows and items stay."""
    return lines.select(F.floor(F.col("tid") / merged).alias("tid"), "item")


def first_items(baskets: DataFrame, length: int) -> DataFrame:
    """The first `length` items of each basket."""
    from pyspark.sql import Window

    rank = F.row_number().over(Window.partitionBy("tid").orderBy("item"))
    return baskets.withColumn("r", rank).where(F.col("r") <= length).drop("r")


#: A multiplicative generator: state -> state * MULTIPLIER mod MODULUS, the same in every SQL engine.
MULTIPLIER, MODULUS = 48_271, 2_147_483_647


def _mixed(key: str) -> str:
    """SQL of a number below MODULUS that depends on a whole number."""
    return f"((({key}) % {MODULUS} * {MULTIPLIER}) % {MODULUS} * {MULTIPLIER}) % {MODULUS}"


def _synthetic_item(avg_len: int, n_items: int, n_patterns: int, pattern_len: int, seed: int) -> str:
    """SQL of the item in a slot of a basket: the first half of a basket comes from patterns, the rest is uniform. Slots are numbered from 0."""
    pattern = f"(({_mixed(f'tid * 7919 + (slot - slot % {pattern_len}) * 104729 + {seed}')}) % {n_patterns})"
    planned = f"({_mixed(f'{pattern} * 15485863 + (slot % {pattern_len}) * 32452843 + {seed + 1}')}) % {n_items}"
    noise = f"({_mixed(f'tid * 49979687 + slot * 67867967 + {seed + 2}')}) % {n_items}"
    return f"CASE WHEN 2 * slot < {avg_len} THEN {planned} ELSE {noise} END"


def synthetic(spark: SparkSession, n_tx: int, avg_len: int, n_items: int, n_patterns: int = 50, pattern_len: int = 4, seed: int = 1) -> DataFrame:
    """Baskets of avg_len items: half from a few patterns of pattern_len items that recur, half uniform. Deterministic in seed."""
    slot = F.explode(F.sequence(F.lit(0), F.lit(avg_len - 1)).cast("array<bigint>")).alias("slot")
    rows = spark.range(n_tx).select(F.col("id").alias("tid"), slot)
    return rows.select("tid", F.expr(_synthetic_item(avg_len, n_items, n_patterns, pattern_len, seed)).alias("item"))


def synthetic_sql(n_tx: int, avg_len: int, n_items: int, n_patterns: int = 50, pattern_len: int = 4, seed: int = 1) -> str:
    return f"SELECT tid, {_synthetic_item(avg_len, n_items, n_patterns, pattern_len, seed)} AS item FROM range({n_tx}) a(tid), range({avg_len}) b(slot)"


def supplier_taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(parent, child): region to nation to supplier."""
    nation = table(spark, sf_dir, "nation")
    region = table(spark, sf_dir, "region")
    top = nation.join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey")).select(F.concat(F.lit("R:"), "r_name").alias("parent"), F.concat(F.lit("N:"), "n_name").alias("child"))
    leaf = table(spark, sf_dir, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))
    return top.unionByName(leaf.select(F.concat(F.lit("N:"), "n_name").alias("parent"), F.concat(F.lit("S:"), F.col("s_suppkey").cast("string")).alias("child")))


def part_taxonomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(parent, child): each part under its type and under its brand."""
    part = table(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand")
    child = F.concat(F.lit("P:"), F.col("p_partkey").cast("string")).alias("child")
    return part.select(F.concat(F.lit("T:"), "p_type").alias("parent"), child).unionByName(part.select(F.concat(F.lit("B:"), "p_brand").alias("parent"), child))


def event_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(sid, t in microseconds, item) of users' events."""
    return table(spark, sf_dir, "events").select(F.col("user_id").alias("sid"), F.unix_micros(F.col("ts").cast("timestamp")).alias("t"), F.col("event_type").alias("item"))


def conversation_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(sid, t: turn, item: role) of conversations: short sequences of few items that repeat."""
    return table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("sid"), F.col("turn").alias("t"), F.col("role").alias("item"))


def customer_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(sid, t in days, item) of customers' ordered part types."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("bigint").alias("t"))
    rows = _lines(spark, sf_dir, "l_orderkey", "l_partkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return rows.join(_parts(spark, sf_dir, "p_type"), F.col("l_partkey") == F.col("p_partkey")).select(F.col("o_custkey").alias("sid"), "t", "item")
