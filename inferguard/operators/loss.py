"""Information-loss measures. Supports are always the original ones."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .hierarchy import Hierarchy


def node_loss(closure: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, n_leaves, loss): leaves below over all leaves, zero at a leaf."""
    n = closure.groupBy("node").agg(F.count("*").alias("n_leaves"))
    total = nodes.where("is_leaf").agg(F.count("*").alias("all_leaves"))
    return n.join(nodes.select("node", "is_leaf"), "node").crossJoin(F.broadcast(total)).select("node", "n_leaves", F.when(F.col("is_leaf"), 0.0).otherwise(F.col("n_leaves") / F.col("all_leaves")).alias("loss"))


def avg_loss(mapping: DataFrame) -> DataFrame:
    """Support-weighted mean of the items' losses; 0 where no item has support."""
    return mapping.agg(F.coalesce(F.sum(F.col("support") * F.col("loss")) / F.sum("support"), F.lit(0.0)).alias("avg_loss"))


def generalization_loss(closure: DataFrame, items: DataFrame, losses: DataFrame) -> DataFrame:
    """(node, mass, gil): support of the leaves below, and that times the node's loss."""
    mass = closure.join(items, closure.leaf == items.item_id).groupBy("node").agg(F.sum("support").alias("mass"))
    return mass.join(losses, "node").select("node", "mass", (F.col("mass") * F.col("loss")).alias("gil"), (F.col("mass") * (1 - F.col("loss"))).alias("residual"))


def split_gain(gil: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, gain) of every inner node: its loss less that of its children."""
    below = nodes.join(gil, "node").where("parent is not null").groupBy("parent").agg(F.sum("gil").alias("below"))
    return gil.join(below, gil.node == below.parent).select("node", (F.col("gil") - F.col("below")).alias("gain"))


def payoff(violators: DataFrame, items: DataFrame) -> DataFrame:
    """(item_id, n_rules, support, payoff) from violators (itemset, n_rules)."""
    hits = violators.select(F.explode("itemset").alias("item_id"), "n_rules").groupBy("item_id").agg(F.sum("n_rules").alias("n_rules"))
    return items.join(hits, "item_id", "left").select("item_id", "item", F.coalesce("n_rules", F.lit(0)).alias("n_rules"), "support", (F.coalesce("n_rules", F.lit(0)) / F.col("support")).alias("payoff"))


def payoff_node(violators: DataFrame, residuals: DataFrame) -> DataFrame:
    """(node, n_rules, residual, payoff) from violators over published nodes and (node, residual).

    What a node's suppression still loses is its mass times one less its loss; nodes without any
    residual (the root) have no payoff.
    """
    hits = violators.select(F.explode("itemset").alias("node"), "n_rules").groupBy("node").agg(F.sum("n_rules").alias("n_rules"))
    rows = residuals.join(hits, "node", "left").withColumn("n_rules", F.coalesce("n_rules", F.lit(0)))
    return rows.withColumn("payoff", F.when(F.col("residual") > 0, F.col("n_rules") / F.col("residual")))


def capacity(baskets: DataFrame) -> DataFrame:
    """(n_items, n_baskets, share, subsets): baskets of each length, the share with at most that many items,
    and the itemsets that a full check of the guarantee makes of them all."""
    n = baskets.groupBy(F.size("items").alias("n_items")).agg(F.sum("weight").alias("n_baskets"))
    upto = W.orderBy("n_items").rowsBetween(W.unboundedPreceding, 0)  # a row for each length, not for each basket
    total = F.sum("n_baskets").over(W.partitionBy())
    return n.select("n_items", "n_baskets", (F.sum("n_baskets").over(upto) / total).alias("share"), F.sum(F.col("n_baskets") * (F.pow(F.lit(2.0), "n_items") - 1)).over(upto).alias("subsets"))


def suppressed_share(mapping: DataFrame) -> DataFrame:
    kind = F.when(F.col("is_sensitive"), "sensitive").otherwise("public")
    return mapping.groupBy(kind.alias("kind")).agg((F.count_if(F.col("reason") == "suppressed") / F.count("*")).alias("share"))


def lowest_common(tree: Hierarchy, leaves) -> int:
    """The deepest node over all the leaves."""
    leaves = frozenset(leaves)
    node = next(iter(leaves))
    while not leaves <= tree.leaves[node]:
        node = tree.parent[node]
    return node


def inject_loss(noisy: DataFrame, tree: Hierarchy, denominator: int | None = None, singleton: str = "leaf") -> DataFrame:
    """avg_loss of rows (items, noisy, weight): each lost item costs the loss of the lowest node over all lost and added ones.

    Leaves are numbered left to right, so the common node of a set is that of its least and
    greatest leaf: one join of two small closures, never a search per row. ``singleton='parent'``
    charges a lone change its leaf's parent instead of the leaf's zero.
    """
    spark = noisy.sparkSession
    total = denominator or tree.size
    closure = tree.closure(spark).join(tree.nodes(spark).select("node", "is_leaf", "n_leaves", "lo", "hi"), "node")
    numbers = F.create_map(*[F.lit(x) for n in tree.nodes(spark).where("is_leaf").collect() for x in (n["node"], n["lo"])])
    lost, added = F.array_except("items", "noisy"), F.array_except("noisy", "items")
    rows = noisy.select("weight", F.size("items").alias("n"), F.size(lost).alias("n_lost"), F.transform(F.concat(lost, added), lambda x: F.element_at(numbers, x)).alias("changed"))
    rows = rows.select("weight", "n", "n_lost", F.array_min("changed").alias("first"), F.array_max("changed").alias("last"))
    ends = rows.where("n_lost > 0").groupBy("first", "last").agg(F.sum(F.col("weight") * F.col("n_lost")).alias("lost"))
    over = ends.join(F.broadcast(closure.select("lo", "hi", "n_leaves", "is_leaf").distinct()), (F.col("lo") <= F.col("first")) & (F.col("hi") >= F.col("last")) & (F.lit(singleton == "leaf") | ~F.col("is_leaf")))
    charged = over.groupBy("first", "last", "lost").agg(F.min(F.when(F.col("is_leaf"), 0).otherwise(F.col("n_leaves"))).alias("n_leaves"))
    cost = charged.agg(F.coalesce(F.sum(F.col("lost") * F.col("n_leaves")), F.lit(0)).alias("cost"))
    whole = rows.agg(F.sum(F.col("weight") * F.col("n")).alias("occurrences"))
    return cost.crossJoin(whole).select((F.col("cost") / F.lit(total) / F.col("occurrences")).alias("avg_loss"))


def mapping_loss(losses: dict[int, Fraction], support: dict[int, int]) -> Fraction:
    total = sum(support.values())
    return sum((losses[i] * support[i] for i in support), Fraction(0)) / total if total else Fraction(0)
