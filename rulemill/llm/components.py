"""Connected components of a link table, by rounds that pull every node towards the smallest of its component.

Defined results: a link with a null end, or of a node with itself, says nothing; repeated links are one; without links there are no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.llm.common import Scratch


#: A node with more neighbours than this, and than a WIDE-th of all links, meets what is known of it by broadcast; there are fewer than 2 * WIDE such nodes.
MANY, WIDE = 1500, 5000


def connected(links: DataFrame, tmp: Scratch) -> DataFrame:
    """(node, root) of every node of links (a, b), except roots themselves; root is the smallest node reachable.

    Each round hands the larger neighbours of a node to its smallest neighbour, then the smaller ones. Rounds are written
    to the shared folder; a few suffice, since each shortens paths by a constant factor.
    """
    edges = tmp.keep(_down(links), "links")
    while found := _unsettled(edges):
        n, widest = found
        most = max(MANY, n // WIDE)
        most = most if widest > most else None
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _down(_least(both, most).where("v > u").select(F.col("v").alias("a"), F.least("u", "m").alias("b")))
        small = _least(large, most).select(F.explode(F.array(F.struct(F.col("v").alias("a"), F.col("m").alias("b")), F.struct(F.col("u").alias("a"), F.col("m").alias("b")))).alias("e"))
        edges = tmp.keep(_down(small.select("e.a", "e.b")), "links")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))


def _least(edges: DataFrame, most: int | None) -> DataFrame:
    """edges (u, v) with m, the smallest v of each u. Nodes of more than `most` neighbours are few, so their rows need not meet in one task; none: there are no such nodes."""
    known = edges.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
    if most is None:
        return edges.join(known.select("u", "m"), "u")
    wide = F.broadcast(known.where(F.col("n") > most).select("u", "m"))
    others = edges.join(wide.select("u"), "u", "left_anti").join(known.where(F.col("n") <= most).select("u", "m"), "u")
    return edges.join(wide, "u").unionByName(others)


def _unsettled(edges: DataFrame) -> tuple[int, int] | None:
    """The numbers of links and of the neighbours of the node that has most; none if every node has one link, to a node without any: stars."""
    ends = edges.select(F.explode(F.array(F.struct("u", F.lit(1).alias("up")), F.struct(F.col("v").alias("u"), F.lit(0).alias("up")))).alias("e")).select("e.*")
    nodes = ends.groupBy("u").agg(F.sum("up").alias("up"), F.count("*").alias("n"))
    chained = F.max((F.col("up") > 0) & (F.col("n") > F.col("up")))
    links, most, between, widest = nodes.agg(F.sum("up"), F.max("up"), chained, F.max("n")).first()
    return (links, widest) if links and (most > 1 or between) else None


def _down(links: DataFrame) -> DataFrame:
    return links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
