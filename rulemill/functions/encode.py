"""Item names to integers, and back: only frequent items get a code, in the order of their names."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rulemill.functions.primitives import dense_ids
from rulemill.model import cols
from rulemill.plans.lattice import bounded

#: Code tables are broadcast up to this many rows, by default.
LIMIT = 1_000_000


def dictionary(f1: DataFrame) -> DataFrame:
    """(i, item): codes from 1. Frequent items number at most items-per-basket / min_support, so one task orders them."""
    return f1.select(F.row_number().over(Window.orderBy("item")).cast("int").alias("i"), "item")


def dictionary_of_all(items: DataFrame) -> DataFrame:
    """(i, item): as dictionary, for any number of items; ranges are numbered apart."""
    return dense_ids(items, "item").select(F.col("id").cast("int").alias("i"), "item")


def encode(rows: DataFrame, codes: DataFrame, n: int | None = None, limit: int = LIMIT) -> DataFrame:
    """(tid, i) of the items that have a code: the join that filters also encodes. n: rows of codes."""
    return rows.join(bounded(codes, n, limit), "item").select("tid", "i")


def decode(level: DataFrame, codes: DataFrame, k: int, n: int | None = None, limit: int = LIMIT) -> DataFrame:
    for c in cols(k):
        names = bounded(codes.select(F.col("i").alias(c), F.col("item").alias(f"name_{c}")), n, limit)
        level = level.join(names, c).drop(c).withColumnRenamed(f"name_{c}", c)
    return level.select(*cols(k), "cnt")
