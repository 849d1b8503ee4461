"""Counting by lists of transaction ids, one for each item, intersected along shared prefixes of the candidates.

Layout `words`: rows (i, w, bits) hold 64 tids each, so an intersection is a join on (w) with a bitwise and, and a count is a sum of
bit counts, all in generated code. Layout `arrays`: rows (i, block, tids) hold sorted arrays of the tids of a block, for sparse items. Lists are
split by tid range either way, so no list outgrows a row, and counts add over the parts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.counting.base import Counter, Prepared
from rulemill.model import cols

#: Tids of a block of the arrays layout, in bits.
BLOCK_BITS = 16


class TidList(Counter):
    name = "tidlist"

    def __init__(self, layout: str = "auto", share_prefixes: bool = True):
        self.layout, self.share_prefixes = layout, share_prefixes

    def prepare(self, p: Prepared) -> None:
        # baskets are numbered where they were gathered, in tid order, so that a task that is run again gives the same numbers; each task has its own range of words
        gathered = p.rows.groupBy("tid").agg(F.collect_list("i").alias("items")).sortWithinPartitions("tid")
        numbered = gathered.select(F.monotonically_increasing_id().alias("t"), "items")  # before the items part
        rows = numbered.select("t", F.explode("items").alias("i"))
        layout = self.layout
        if layout == "auto":  # words pay if a word holds more than one tid of a list on average
            layout = "words" if p.n_rows * 64 >= p.n_tx * max(1, p.n_items) else "arrays"
        if layout == "words":
            bit = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod("t", F.lit(64)).cast("int"))
            lists = rows.groupBy("i", F.shiftright("t", 6).alias("w")).agg(F.bit_or(bit).alias("list"))
        else:
            lists = rows.groupBy("i", F.shiftright("t", BLOCK_BITS).alias("w")).agg(F.sort_array(F.collect_list("t")).alias("list"))
        p.state |= {"lists": p.keep(lists, "tid-lists"), "layout": layout}

    def _and(self, p: Prepared, a: str, b: str):
        return F.col(a).bitwiseAND(F.col(b)) if p.state["layout"] == "words" else F.array_intersect(a, b)

    def _some(self, p: Prepared, a: str):
        return F.col(a) != 0 if p.state["layout"] == "words" else F.size(a) > 0

    def _size(self, p: Prepared, a):
        return F.bit_count(a) if p.state["layout"] == "words" else F.size(a)

    def side(self, p: Prepared, item: str, name: str) -> DataFrame:
        return p.state["lists"].select("w", F.col("i").alias(item), F.col("list").alias(name))

    def count(self, p: Prepared, k: int, candidates: DataFrame | None, n: int | None) -> DataFrame:
        if candidates is None:  # lists of pairs meet by tid word alone
            joined = self.side(p, "i1", "a").join(self.side(p, "i2", "b"), "w").where("i1 < i2")
            return self._sum(p, joined, 2)
        running = self.side(p, "i1", "a")
        for level in range(2, k + 1):
            if self.share_prefixes:
                prefixes = candidates.select(*cols(level))
                prefixes = p.small(prefixes.distinct() if level < k else prefixes, n)
                running = running.join(prefixes, cols(level - 1))
            elif level == 2:
                running = running.join(p.small(candidates, n), "i1")
            running = running.join(self.side(p, f"i{level}", "b"), ["w", f"i{level}"])
            if level < k:
                running = running.withColumn("a", self._and(p, "a", "b")).drop("b").where(self._some(p, "a"))
        return self._sum(p, running, k)

    def _sum(self, p: Prepared, joined: DataFrame, k: int) -> DataFrame:
        """Last intersection and count in one expression."""
        both = self._size(p, self._and(p, "a", "b"))
        return joined.groupBy(*cols(k)).agg(F.sum(both).cast("bigint").alias("cnt")).where("cnt > 0")
