"""Chat logs hold every snapshot of a growing conversation. Keep the maximal ones and render them.

Each turn gets two 64-bit hashes that bind its place, role and text; running sums of their halves over the turns of a
conversation are rolling hashes of every prefix. A conversation goes if its whole hash equals that of a proper prefix of
another (anti-join on the distinct prefix hashes), and of equal ones the smallest conv_id stays (partial minimum, then
semi-join). Only integers are shuffled until the maximal conversations are rendered.

Defined results: null role or text counts as empty; a null turn sorts first; rows of the same turn number are ordered by
role, then text; rows without conv_id are left out; an empty table gives no rows; extra columns are ignored. Long conversations are
rendered in parts of PART_TURNS turns, so no group that one task gathers is unbounded.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

PART_TURNS = 256
ROLLING = ["n_turns", "h1", "h2", "h3", "h4"]


def numbered_turns(turns: DataFrame) -> DataFrame:
    """(conv_id, n_turns: place from 1, role, text, h1..h4: rolling hashes of the prefix that ends here)."""
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    rows = turns.where("conv_id is not null").select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.withColumn("n_turns", F.row_number().over(order).cast("bigint"))
    a, b = F.xxhash64("n_turns", "role", "text"), F.xxhash64(F.lit("second"), "text", "role", "n_turns")
    halves = {"h1": a.bitwiseAND(F.lit(0xFFFFFFFF)), "h2": F.shiftrightunsigned(a, 32), "h3": b.bitwiseAND(F.lit(0xFFFFFFFF)), "h4": F.shiftrightunsigned(b, 32)}
    running = order.rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumns({k: F.sum(v).over(running) for k, v in halves.items()})


def maximal(prefixes: DataFrame) -> DataFrame:
    """conv_id of each conversation that is no proper prefix of another and the first of its equals."""
    ends = Window.partitionBy("conv_id")
    marked = prefixes.withColumn("last", F.max("n_turns").over(ends))
    whole = marked.where("n_turns = last").groupBy(*ROLLING).agg(F.min("conv_id").alias("conv_id"))
    proper = marked.where("n_turns < last").select(*ROLLING).distinct()
    return whole.join(proper, ROLLING, "left_anti").select("conv_id")


def collapse_conversations(turns: DataFrame, keep_text: bool = True) -> DataFrame:
    """(conv_id, part, n_turns: of this part, rendered) of the maximal conversations."""
    numbered = numbered_turns(turns)
    kept = maximal(numbered.select("conv_id", *ROLLING))
    said = F.concat(F.lit("<|"), "role", F.lit("|>\n"), "text", F.lit("<|end|>"))
    rows = numbered.join(kept, "conv_id", "left_semi").select("conv_id", F.floor((F.col("n_turns") - 1) / PART_TURNS).alias("part"), F.struct("n_turns", said.alias("said")).alias("t"))
    parts = rows.groupBy("conv_id", "part").agg(F.sort_array(F.collect_list("t")).alias("ts"))
    rendered = F.array_join(F.col("ts.said"), "\n")
    return parts.select("conv_id", "part", F.size("ts").cast("bigint").alias("n_turns"), (rendered if keep_text else F.sha2(rendered, 256)).alias("rendered"))
