"""Association rules from frequent itemsets, two ways, and their compact form."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.config import MiningConfig
from rulemill.functions.primitives import proper_subset_rows
from rulemill.session import materialise


def rules_by_subsets(itemsets: DataFrame, cfg: MiningConfig) -> DataFrame:
    """(antecedent, consequent, cnt, support, confidence): every split of every set, joined with the antecedent's count. A set of k items has 2^k - 2 splits; for long sets rules_by_consequent looks at those that can hold only."""
    split = proper_subset_rows(itemsets.select("items", "cnt", "support"), "items", "antecedent")
    known = itemsets.select(F.col("items").alias("antecedent"), F.col("cnt").alias("cnt_a"))
    held = split.join(known, "antecedent").where(cfg.confident(F.col("cnt"), F.col("cnt_a")))
    return held.select("antecedent", F.array_except("items", "antecedent").alias("consequent"), "cnt", "support", (F.col("cnt") / F.col("cnt_a")).alias("confidence"))


def rules_by_consequent(itemsets: DataFrame, cfg: MiningConfig) -> DataFrame:
    """The same rules without subset functions: consequents grow item by item, only from consequents that already hold for that set."""
    sets = itemsets.where("k > 1").select("items", "cnt", "support", "k")
    known = itemsets.select(F.col("items").alias("antecedent"), F.col("cnt").alias("cnt_a"))
    heads = sets.select("items", "cnt", "support", "k", F.explode(F.transform("items", lambda x: F.array(x))).alias("head"))
    parts, size = [], 1
    while True:
        open_ = heads.withColumn("antecedent", F.array_except("items", "head")).join(known, "antecedent")
        now = materialise(open_.where(cfg.confident(F.col("cnt"), F.col("cnt_a"))), "rules")
        parts.append(now)
        if now.where(F.col("k") > size + 1).isEmpty():
            break
        a = now.where(F.col("k") > size + 1).select("items", "cnt", "support", "k", "head")
        b = a.select("items", F.col("head").alias("other"))
        same = F.slice("head", 1, size - 1) == F.slice("other", 1, size - 1) if size > 1 else F.lit(True)
        grown = a.join(b, "items").where(same & (F.element_at("head", -1) < F.element_at("other", -1)))
        grown = grown.select("items", "cnt", "support", "k", F.concat("head", F.slice("other", -1, 1)).alias("head"))
        size += 1
        # every smaller part of the new consequent must hold too
        smaller = grown.select("*", F.explode(F.expr("transform(sequence(0, size(head) - 1), j -> filter(head, (x, i) -> i <> j))")).alias("part"))
        held = smaller.join(b.select("items", F.col("other").alias("part")), ["items", "part"], "left_semi")
        heads = held.groupBy("items", "cnt", "support", "k", "head").count().where(F.col("count") == size).drop("count")
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.select("antecedent", F.col("head").alias("consequent"), "cnt", "support", (F.col("cnt") / F.col("cnt_a")).alias("confidence"))


def compact_rules(rules: DataFrame) -> DataFrame:
    """One item list and the place where the consequent begins."""
    return rules.select(F.concat("antecedent", "consequent").alias("items"), F.size("antecedent").alias("split"), "support", "confidence")


def widen_rules(rules: DataFrame, width: int) -> DataFrame:
    """Null-padded antecedent (t1..) and consequent (h1..) columns."""
    part = lambda name, prefix: [F.get(name, F.lit(j)).alias(f"{prefix}{j + 1}") for j in range(width)]
    return rules.select(*part("antecedent", "t"), *part("consequent", "h"), "support", "confidence")
