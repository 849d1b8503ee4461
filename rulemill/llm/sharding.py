"""Sharding by vector bin packing: bytes, tokens and rows are balanced together.

Equal texts form a group. Groups above a share of a shard's capacity are items of their own (there can be at most
3 * shards / LONE of them, a bound that does not grow with the data); a group above SPLIT of a capacity is cut into pieces by a hash
of doc_id and the row's place in the stored table, so copies of one doc_id part too; all smaller groups are hashed into BUNDLES bundles. So the driver packs a bounded number of items: largest
first, each into the shard where the dot product of its size vector with the residual capacity is highest. Rows
find their shard by a broadcast join on the bounded item table. The law that holds is `bytes`.

Slots: rows of a shard are cut into blocks by hash, blocks get offsets from their counts, and rows are numbered within
their block, so that no task sorts a whole shard.

Defined results: a null text has size 16 (an empty one too) and nulls form one group; repeated rows and null doc_ids keep a slot each; a single text larger than a shard's share fills one
shard beyond its share (a row is never cut); an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rulemill.llm.common import Scratch, materialise

SPLIT, PIECE, LONE, BUNDLES = 1 / 8, 1 / 32, 1 / 400, 4096
#: Weight of bytes, tokens and rows in the dot product; bytes lead because the law is theirs.
WEIGHTS = (0.8, 0.1, 0.1)
SLOT_BLOCK, MAX_BLOCKS = 50_000, 16_384


def pack(sizes: np.ndarray, bins: int, weights=WEIGHTS) -> np.ndarray:
    """Bin of each item (rows of sizes: one column for each resource)."""
    if not len(sizes):
        return np.zeros(0, int)
    share = sizes / np.maximum(sizes.sum(axis=0) / bins, 1e-9)
    residual, out = np.ones((bins, share.shape[1])), np.zeros(len(sizes), int)
    w = np.asarray(weights)
    for i in np.argsort(-share.max(axis=1), kind="stable"):
        out[i] = best = int(np.argmax(residual @ (w * share[i])))
        residual[best] -= share[i]
    return out


def assign_shards(docs: DataFrame, shards: int = 40) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard)."""
    text = F.coalesce("text", F.lit(""))
    base = docs.select(
        "doc_id",
        (F.octet_length(text) + 16).cast("bigint").alias("size"),
        (F.char_length(text) - F.char_length(F.replace(text, F.lit(" "), F.lit(""))) + 1).cast("bigint").alias("tokens"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.when(F.col("text").isNull(), "null").otherwise(F.md5(F.col("text").cast("binary"))).alias("g"),
    )
    with Scratch(docs.sparkSession, "shards") as tmp:
        placed = _placed(tmp.keep(base.withColumn("place", F.monotonically_increasing_id()), "base"), shards)
    before = Window.partitionBy("shard").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    starts = placed.groupBy("shard", "block").count().select("shard", "block", F.coalesce(F.sum("count").over(before), F.lit(0).cast("bigint")).alias("start"))
    within = F.row_number().over(Window.partitionBy("shard", "block").orderBy("doc_id", "g"))
    slots = placed.withColumn("within", within).join(F.broadcast(starts), ["shard", "block"])
    return slots.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("start") + F.col("within") - 1).cast("bigint").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def _placed(base: DataFrame, shards: int) -> DataFrame:
    """base with shard and block, stored."""
    groups = base.groupBy("g").agg(F.sum("size").alias("size"), F.sum("tokens").alias("tokens"), F.count("*").alias("rows"))
    total = base.agg(F.sum("size"), F.sum("tokens"), F.count("*")).first()
    caps = [max(1, x or 0) / shards for x in total]
    n = total[2]
    share = F.greatest(*(F.col(c) / F.lit(float(v)) for c, v in zip(("size", "tokens", "rows"), caps, strict=True)))
    lone = groups.withColumn("share", share).where(F.col("share") > LONE)
    pieces = F.when((F.col("share") > SPLIT) & (F.col("rows") > 1), F.least("rows", F.ceil(F.col("share") / PIECE))).otherwise(F.lit(1).cast("bigint"))
    lone = lone.select("g", pieces.alias("pieces"))
    bundle = F.concat(F.lit("bundle "), F.pmod(F.xxhash64("g"), F.lit(BUNDLES)))
    piece = F.concat("g", F.lit(" "), F.pmod(F.xxhash64("doc_id", "place"), F.col("pieces")))
    units = base.join(F.broadcast(lone), "g", "left").withColumn("unit", F.when(F.col("pieces").isNull(), bundle).otherwise(piece)).drop("pieces")
    rows = units.groupBy("unit").agg(F.sum("size"), F.sum("tokens"), F.count("*")).orderBy("unit").collect()  # bounded, see above
    bins = pack(np.array([r[1:] for r in rows], float).reshape(-1, 3), shards)
    table = pa.table({"unit": pa.array([r[0] for r in rows], pa.string()), "shard": pa.array(bins, pa.int32())})
    placed = units.join(F.broadcast(base.sparkSession.createDataFrame(table)), "unit")
    blocks = int(min(MAX_BLOCKS, max(1, n // shards // SLOT_BLOCK + 1)))
    block = F.pmod(F.xxhash64("doc_id", "place"), F.lit(blocks)).cast("int")
    return materialise(placed.withColumn("block", block).drop("unit", "tokens", "place"), "shard-placed")
