"""Engine primitives: subsets of a set, list intersection, gather and scatter, dense ids, and table functions over groups.

Subset functions are expressions of higher-order functions, so they stay in the JVM; the same operations are offered as Python
table functions for SQL users.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Above so many items the subsets of a set are rows only, not one array.
MAX_SUBSET_ITEMS = 20
#: Bits of a mask that one generator lists; MASKS of them number the subsets of a set of up to 60 items.
MASK_BITS, MASKS = 15, 4


def k_subsets_sql(array: str, k: int, depth: int = 0) -> str:
    """SQL of all k-subsets of a sorted array, each sorted."""
    if k == 1:
        return f"transform({array}, v{depth} -> array(v{depth}))"
    x, i, rest = f"x{depth}", f"p{depth}", f"r{depth}"
    tail = f"slice({array}, {i} + 2, greatest(0, size({array}) - {i} - 1))"
    inner = k_subsets_sql(rest, k - 1, depth + 1)
    return f"flatten(transform({array}, ({x}, {i}) -> transform(array({tail}), {rest} -> transform({inner}, s{depth} -> concat(array({x}), s{depth})))[0]))"


def k_subsets(column: str, k: int) -> Column:
    return F.expr(k_subsets_sql(column, k))


def k_subset_rows(df: DataFrame, column: str, k: int, carry: tuple[str, ...] = ()) -> DataFrame:
    """(carry, i1..ik): a row for each k-subset of a sorted array, position by position, so that no value holds them all."""
    rows = df.where(F.size(column) >= k).select(*carry, F.col(column).alias("rest"))
    for j in range(1, k + 1):
        found = [f"i{n}" for n in range(1, j)]
        rows = rows.select(*carry, *found, "rest", F.posexplode("rest").alias("place", f"i{j}")).where(F.col("place") + k - j < F.size("rest"))
        rest = F.slice("rest", F.col("place") + 2, F.size("rest")).alias("rest")
        rows = rows.select(*carry, *found, f"i{j}", *([rest] if j < k else []))
    return rows


def subsets_minus_one(column: str) -> Column:
    """All subsets that lack one item, in the order of the missing place."""
    return F.expr(f"transform(sequence(0, size({column}) - 1), j -> filter({column}, (x, i) -> i <> j))")


def proper_subsets(column: str) -> Column:
    """All proper non-empty subsets, by bit mask, in one array; an error above MAX_SUBSET_ITEMS items, whose subsets proper_subset_rows lists."""
    masks = f"sequence(1L, shiftleft(1L, size({column})) - 2)"
    listed = f"transform({masks}, m -> filter({column}, (x, i) -> (shiftright(m, i) & 1) = 1))"
    return F.expr(f"if(size({column}) < 2, array(), if(size({column}) <= {MAX_SUBSET_ITEMS}, {listed}, raise_error('proper_subsets: more than {MAX_SUBSET_ITEMS} items')))")


def proper_subset_rows(df: DataFrame, column: str, name: str) -> DataFrame:
    """df with a row for each proper non-empty subset of `column`, as column `name`. The masks are numbered by chained generators, so rows stream; an error above MASKS * MASK_BITS items."""
    most = MASKS * MASK_BITS
    rows = df.where(F.size(column) > 1).withColumn("mask", F.expr(f"if(size({column}) > {most}, raise_error('proper_subset_rows: more than {most} items'), 0L)"))
    for j in reversed(range(MASKS)):
        last = f"shiftleft(1L, least({MASK_BITS}, greatest(0, size({column}) - {j * MASK_BITS}))) - 1"
        rows = rows.withColumn("part", F.explode(F.expr(f"sequence(0L, {last})"))).withColumn("mask", F.expr(f"mask + shiftleft(part, {j * MASK_BITS})")).drop("part")
    rows = rows.where(f"mask > 0 AND mask < shiftleft(1L, size({column})) - 1")
    return rows.withColumn(name, F.expr(f"filter({column}, (x, i) -> (shiftright(mask, i) & 1) = 1)")).drop("mask")


def intersect(a: Column, b: Column) -> Column:
    return F.array_intersect(a, b)


def intersect_count(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b)).cast("bigint")


def words_and_count(a: str, b: str) -> Column:
    """Common bits of two arrays of 64-bit words of equal length."""
    return F.expr(f"aggregate(zip_with({a}, {b}, (x, y) -> bit_count(x & y)), 0L, (s, n) -> s + n)")


def gather(df: DataFrame, by: str, value: str) -> DataFrame:
    """(by, items): sorted distinct values of each group."""
    return df.groupBy(by).agg(F.sort_array(F.collect_set(value)).alias("items"))


def scatter(df: DataFrame, by: str, items: str, value: str) -> DataFrame:
    return df.select(by, F.explode(items).alias(value))


def dense_ids(df: DataFrame, column: str, mode: str = "ranges", keep: Callable[[DataFrame, str], DataFrame] | None = None) -> DataFrame:
    """(column, id): ids from 1 in the order of the distinct values.

    `ranges` sorts by range partitions, counts them, and adds the sum of the earlier counts (one row for each partition) to ranks within a
    partition (keep stores them in a folder of the caller's); `serial` numbers all rows in one task, as a counter over ordered rows would.
    """
    values = df.select(column).distinct()
    if mode == "serial":
        return values.withColumn("id", F.row_number().over(Window.orderBy(column)).cast("bigint"))
    spark = df.sparkSession
    from rulemill.session import materialise

    parts = values.repartitionByRange(int(spark.conf.get("spark.sql.shuffle.partitions")), column).withColumn("part", F.spark_partition_id())
    parts = (keep or materialise)(parts, "ranges")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    starts = parts.groupBy("part").count().select("part", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("start"))
    rank = F.row_number().over(Window.partitionBy("part").orderBy(column))
    return parts.withColumn("r", rank).join(F.broadcast(starts), "part").select(column, (F.col("start") + F.col("r")).cast("bigint").alias("id"))


class KSubsets:
    """Table function: all k-subsets of an array, as strings joined by commas."""

    def eval(self, items: list[str], k: int):
        for s in combinations(sorted(items or []), k):
            yield (",".join(map(str, s)),)


class ProperSubsets:
    """Table function: every split of a set into antecedent and consequent."""

    def eval(self, items: list[str]):
        items = sorted(items or [])
        for n in range(1, len(items)):
            for a in combinations(items, n):
                yield ",".join(a), ",".join(x for x in items if x not in a)


class Gather:
    """Table function over a partition ordered by item: one row (tid, items) for each tid."""

    def __init__(self):
        self.tid, self.items = None, []

    def eval(self, row):
        if self.tid is not None and row["tid"] != self.tid:
            yield self.tid, ",".join(self.items)
            self.items = []
        self.tid = row["tid"]
        self.items.append(str(row["item"]))

    def terminate(self):
        if self.tid is not None:
            yield self.tid, ",".join(self.items)


class GatherPairs:
    """Table function: gather and combine in one; all pairs of each tid's items."""

    def __init__(self):
        self.tid, self.items = None, []

    def eval(self, row):
        if row["tid"] != self.tid:
            self.tid, self.items = row["tid"], []
        item = str(row["item"])
        for other in self.items:
            yield other, item
        self.items.append(item)


class SerialIds:
    """Table function over one ordered partition: a new id whenever the value changes."""

    def __init__(self):
        self.value, self.id = None, 0

    def eval(self, row):
        if self.id == 0 or row["value"] != self.value:
            self.value, self.id = row["value"], self.id + 1
            yield self.value, self.id


def register(spark: SparkSession) -> None:
    """Make the table functions callable in SQL."""
    for name, cls, kind in (
        ("k_subsets", KSubsets, "subset: string"),
        ("proper_subsets", ProperSubsets, "antecedent: string, consequent: string"),
        ("gather_items", Gather, "tid: bigint, items: string"),
        ("gather_pairs", GatherPairs, "i1: string, i2: string"),
        ("serial_ids", SerialIds, "value: bigint, id: bigint"),
    ):
        spark.udtf.register(name, F.udtf(cls, returnType=kind))
