"""What can still be mined from published data, and whether it is true."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.itemsets import LITERAL_IDS, count_level, ids


def mine_rules(baskets: DataFrame, min_support: int, min_conf: float, max_items: int | None = None) -> DataFrame:
    """(antecedent, consequent, support, conf) of frequent itemsets, level by level until one has none.

    Items in no frequent set of a level are in none of the next. ``max_items`` ends it earlier.
    """
    counts, size = None, 1
    while True:
        level = count_level(baskets, size).where(F.col("n") >= min_support).persist()
        found = [r[0] for r in level.select(F.explode("chosen")).distinct().collect()]
        counts = level if counts is None else counts.unionByName(level)
        if not found or size == max_items:
            break
        if len(found) <= LITERAL_IDS:
            baskets = baskets.withColumn("items", F.array_intersect("items", ids(found)))
        size += 1
    rules = counts.where(F.size("chosen") > 1).select("chosen", F.col("n").alias("support"), F.explode("chosen").alias("consequent"))
    rules = rules.withColumn("antecedent", F.array_remove("chosen", F.col("consequent")))
    base = counts.select(F.col("chosen").alias("antecedent"), F.col("n").alias("sup_ant"))
    return rules.join(base, "antecedent").select("antecedent", "consequent", "support", (F.col("support") / F.col("sup_ant")).alias("conf")).where(F.col("conf") >= min_conf)


def mine_frequent(baskets: DataFrame, min_share: float, min_conf: float) -> DataFrame:
    """The same by frequent-pattern growth, for low supports; weights are unfolded first."""
    from pyspark.ml.fpm import FPGrowth

    rows = baskets.where(F.size("items") > 0).select("items", F.explode(F.sequence(F.lit(1), F.col("weight").cast("int"))).alias("copy"))
    return FPGrowth(itemsCol="items", minSupport=min_share, minConfidence=min_conf).fit(rows).associationRules


def untrue(published_rules: DataFrame, remapped: DataFrame, min_support: int, max_items: int | None = None) -> DataFrame:
    """Published rules that the mapped originals don't give with the same support and confidence: none, if all is well."""
    again = mine_rules(remapped, min_support, 0.0, max_items).withColumnsRenamed({"support": "true_support", "conf": "true_conf"})
    return published_rules.join(again, ["antecedent", "consequent"], "left").where("true_support is null or true_support <> support or abs(true_conf - conf) > 1e-12")


def preserved(original: DataFrame, published: DataFrame, min_support: int, min_conf: float, max_items: int | None = None) -> DataFrame:
    """(n_original, n_kept): how many of the original rules are still mined as they were."""
    was, now = mine_rules(original, min_support, min_conf, max_items), mine_rules(published, min_support, min_conf, max_items)
    kept = was.join(now.select("antecedent", "consequent"), ["antecedent", "consequent"], "left_semi").agg(F.count("*").alias("n_kept"))
    return was.agg(F.count("*").alias("n_original")).crossJoin(kept)
