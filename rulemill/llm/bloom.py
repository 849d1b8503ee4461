"""A blocked Bloom filter as a table: 64-bit blocks, several bits of one block for each key, built and probed by column expressions.

Its size is a parameter, so its broadcast has a proven bound; only the share of false positives grows with the keys.

Defined results: a null key is one key like any other; repeated keys change nothing; a filter of no keys lets nothing pass. The names
`bloom_block` and `bloom_bits` are the filter's; tables that are probed must not have them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PROBES = 6
MAX_BLOCKS = 1 << 20
#: Bits of the filter for each key, before rounding up to whole blocks.
BITS_PER_KEY = 16


def blocks_for(n_keys: int) -> int:
    return min(MAX_BLOCKS, max(64, n_keys * BITS_PER_KEY // 64))


def block_of(key: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(key, F.lit(1)), F.lit(blocks)).cast("int")


def mask_of(key: Column) -> Column:
    """PROBES bits of a 64-bit word, from six-bit slices of a second hash."""
    bits, mask = F.xxhash64(key, F.lit(2)), F.lit(0).cast("bigint")
    for i in range(PROBES):
        place = F.shiftrightunsigned(bits, 10 * i).bitwiseAND(F.lit(63)).cast("int")
        mask = mask.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), place))
    return mask


def build(keys: DataFrame, key: str, blocks: int) -> DataFrame:
    """Table (bloom_block, bloom_bits)."""
    rows = keys.select(block_of(F.col(key), blocks).alias("bloom_block"), mask_of(F.col(key)).alias("m"))
    return rows.groupBy("bloom_block").agg(F.bit_or("m").alias("bloom_bits"))


class Filter:
    """The filter of a table's keys, to be probed by any number of tables."""

    def __init__(self, keys: DataFrame, key: str):
        self.n_keys = keys.count()
        self.blocks = blocks_for(self.n_keys)
        self.table = build(keys, key, self.blocks)

    def possible(self, rows: DataFrame, key: Column | str) -> DataFrame:
        """The rows whose key may be in the filter; every row whose key is in it."""
        key = F.col(key) if isinstance(key, str) else key
        probed = rows.join(F.broadcast(self.table), block_of(key, self.blocks) == F.col("bloom_block"))
        return probed.where(F.col("bloom_bits").bitwiseAND(mask_of(key)) == mask_of(key)).drop("bloom_block", "bloom_bits")

    def absent(self, rows: DataFrame, key: Column | str) -> DataFrame:
        """The other rows: no key of theirs is in the filter's table."""
        key = F.col(key) if isinstance(key, str) else key
        probed = rows.join(F.broadcast(self.table), block_of(key, self.blocks) == F.col("bloom_block"), "left")
        hit = F.coalesce("bloom_bits", F.lit(0).cast("bigint")).bitwiseAND(mask_of(key)) == mask_of(key)
        return probed.where(~hit).drop("bloom_block", "bloom_bits")


def without(rows: DataFrame, bad: DataFrame, key: Column, name: str) -> DataFrame:
    """The rows whose key is not in the column `name` of bad. Only rows that the filter cannot clear are moved, to an exact anti-join; the others stay where they are."""
    seen = Filter(bad, name)
    if not seen.n_keys:
        return rows
    listed = bad.select(F.col(name).alias("bloom_key"), F.lit(True).alias("bloom_listed")).distinct()
    # an outer join and a filter, since the optimiser moves an anti-join in front of the filter's join, where all rows would be shuffled
    doubtful = seen.possible(rows, key).join(listed, key == F.col("bloom_key"), "left").where(F.col("bloom_listed").isNull())
    return seen.absent(rows, key).unionByName(doubtful.drop("bloom_key", "bloom_listed"))
