"""Supports, covers, sensitive association rules and the guarantee check."""

from __future__ import annotations

from fractions import Fraction
from math import comb

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.itemsets import count_levels, exact, ids, subsets, touches


#: Antecedent sizes are counted in one pass while that makes at most this many itemsets a basket on average.
BAND = 64


class LevelBudgetExceeded(RuntimeError):
    """Checking a level would enumerate more itemsets than allowed; no weaker check is made instead."""


def support(baskets: DataFrame, itemsets: DataFrame) -> DataFrame:
    """(itemset, tx_support) for a short list of itemsets."""
    hit = baskets.join(F.broadcast(itemsets), F.size(F.array_except("itemset", "items")) == 0)
    counted = hit.groupBy("itemset").agg(F.sum("weight").alias("tx_support"))
    return itemsets.join(counted, "itemset", "left").select("itemset", F.coalesce("tx_support", F.lit(0)).cast("long").alias("tx_support"))


def item_support(baskets: DataFrame) -> DataFrame:
    return baskets.select(F.explode("items").alias("item_id"), "weight").groupBy("item_id").agg(F.sum("weight").alias("support"))


def covers(baskets: DataFrame) -> DataFrame:
    """(item_id, bucket, cover): each item's transactions as bitmaps of 32k rows; needs integer ids."""
    rows = baskets.select(F.explode("items").alias("item_id"), F.col("basket_id").cast("long").alias("b"))
    return rows.groupBy("item_id", F.bitmap_bucket_number("b").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("b")).alias("cover"))


def intersect_covers(cover: DataFrame, itemsets: DataFrame) -> DataFrame:
    """(itemset, tx_support) by meeting the members' covers bucket by bucket."""
    wanted = itemsets.select("itemset", F.size("itemset").alias("k"), F.explode("itemset").alias("item_id"))
    met = cover.join(F.broadcast(wanted), "item_id").groupBy("itemset", "k", "bucket").agg(F.bitmap_and_agg("cover").alias("both"), F.count("*").alias("n"))
    found = met.where("n = k").groupBy("itemset").agg(F.sum(F.bitmap_count("both")).alias("tx_support"))
    return itemsets.join(found, "itemset", "left").select("itemset", F.coalesce("tx_support", F.lit(0)).cast("long").alias("tx_support"))


def cover_levels(baskets: DataFrame, size: int, buckets: int = 64) -> DataFrame:
    """(chosen, n) of itemsets of ``size`` items by meeting covers level by level; needs basket_id, weight 1.

    A cover is the sorted baskets of an itemset within a bucket. An itemset of a level meets those of
    the same beginning and a later last item, so a level is one join and no basket is read again.
    """
    rows = baskets.select(F.explode("items").alias("last"), F.pmod(F.hash("basket_id"), F.lit(buckets)).alias("bucket"), "basket_id")
    level = rows.groupBy("last", "bucket").agg(F.sort_array(F.collect_set("basket_id")).alias("cover")).withColumn("head", F.array().cast("array<int>"))
    for _ in range(size - 1):
        later = level.select("head", "bucket", F.col("last").alias("later"), F.col("cover").alias("other"))
        met = level.join(later, ["head", "bucket"]).where("last < later")
        level = met.select(F.concat("head", F.array("last")).alias("head"), "bucket", F.col("later").alias("last"), F.array_intersect("cover", "other").alias("cover")).where(F.size("cover") > 0)
    return level.groupBy(F.concat("head", F.array("last")).alias("chosen")).agg(F.sum(F.size("cover")).alias("n"))


def rules_between(baskets: DataFrame, sensitive, low: int, high: int, antecedent_domain: str = "all", new=None, keys: tuple[str, ...] = (), heads: str | None = None) -> DataFrame:
    """Rules with ``low`` to ``high`` antecedent items and one sensitive consequent, support at least one.

    ``new`` restricts to antecedents that touch those ids, ``heads`` to those with a leading item of their
    basket. Itemsets are made and counted once; each then stands as an antecedent and as the union of a rule for
    each of its sensitive items, and the two meet by antecedent without a join.
    """
    chosen, none = F.col("chosen"), F.array().cast("array<int>")
    as_antecedent = F.size(chosen) <= high
    as_union = (F.size(chosen) > low) & touches(chosen, sensitive)
    if antecedent_domain != "all":
        as_antecedent &= ~touches(chosen, sensitive)
    fresh = touches(chosen, new) if new is not None else F.lit(True)
    counts = count_levels(baskets, low, high + 1, *keys, heads=heads, keep=(as_antecedent | as_union) & fresh)
    # 0, which is no item, marks the antecedent itself.
    roles = F.concat(F.when(as_antecedent, F.array(F.lit(0))).otherwise(none), F.when(as_union, F.array_intersect(chosen, ids(sensitive))).otherwise(none))
    rows = counts.select(*keys, "chosen", "n", F.explode(roles).alias("consequent"))
    rows = rows.select(*keys, F.when(F.col("consequent") == 0, chosen).otherwise(F.array_remove(chosen, F.col("consequent"))).alias("antecedent"), "consequent", "n")
    own = F.max(F.when(F.col("consequent") == 0, F.col("n"))).over(W.partitionBy(*keys, "antecedent"))
    met = rows.withColumn("sup_ant", own).where((F.col("consequent") != 0) & F.col("sup_ant").isNotNull())
    return met.select(*keys, F.array_sort(F.concat("antecedent", F.array("consequent"))).alias("itemset"), "antecedent", "consequent", F.col("n").alias("sup_both"), "sup_ant", (F.col("n") / F.col("sup_ant")).alias("conf"))


def sensitive_rules(baskets: DataFrame, sensitive, size: int, antecedent_domain: str = "all", new=None) -> DataFrame:
    """The rules of one antecedent size."""
    return rules_between(baskets, sensitive, size, size, antecedent_domain, new)


def last_of_band(baskets: DataFrame, sensitive, level: int, max_size: int | None = None, budget: int | None = None, heads: str | None = None) -> tuple[int | None, int]:
    """The last antecedent size worth counting together with ``level`` (None where no rule is left), and the last of all.

    Counts of itemsets that no deletion touches stay as they are, so sizes counted together give the
    same picks as one after another. Itemset rows are counted exactly, from the lengths of baskets.
    """
    lead = F.col(heads) if heads else F.size("items")
    lengths = baskets.groupBy(F.size("items").alias("n"), lead.alias("h"), touches(F.col("items"), sensitive).alias("held")).agg(F.count("*").alias("rows")).collect()
    deep = max((r["n"] for r in lengths if r["held"]), default=0) - 1
    deep = deep if max_size is None else min(deep, max_size)
    if level > deep:
        return None, deep

    def made(k: int) -> int:
        return sum(r["rows"] * (comb(r["n"], k) - comb(r["n"] - r["h"], k)) for r in lengths)

    if budget is not None and made(level + 1) > budget:
        raise LevelBudgetExceeded(f"level {level} would make {made(level + 1)} itemset rows")
    last, total, limit = level, made(level) + made(level + 1), BAND * sum(r["rows"] for r in lengths)
    while last < deep and total + (more := made(last + 2)) <= limit and (budget is None or more <= budget):
        last, total = last + 1, total + more
    return last, deep


def band_violators(baskets: DataFrame, sensitive, rho: Fraction, low: int, high: int, strict: bool = True, keys: tuple[str, ...] = (), heads: str | None = None) -> DataFrame:
    """(itemset, n_rules) of the unions of violating rules with ``low`` to ``high`` antecedent items."""
    found = rules_between(baskets, sensitive, low, high, keys=keys, heads=heads).where(breaks(rho, strict))
    return found.groupBy(*keys, "itemset").agg(F.count("*").alias("n_rules"))


def breaks(rho: Fraction, strict: bool = True) -> Column:
    """The integer test: confidence at or above rho (above it, if not strict)."""
    left, right = F.col("sup_both") * rho.denominator, F.col("sup_ant") * rho.numerator
    return left >= right if strict else left > right


def prior_rules(baskets: DataFrame, sensitive) -> DataFrame:
    """Rules of the empty antecedent: each sensitive item's share of all baskets."""
    total = baskets.agg(F.sum("weight").alias("sup_ant"))
    own = item_support(baskets).where(F.col("item_id").isin(sorted(sensitive)))
    return own.crossJoin(F.broadcast(total)).select(F.array("item_id").alias("itemset"), F.array().cast("array<int>").alias("antecedent"), F.col("item_id").alias("consequent"), F.col("support").alias("sup_both"), "sup_ant", (F.col("support") / F.col("sup_ant")).alias("conf"))


def violations(baskets: DataFrame, sensitive, rho, strict: bool = True, max_size: int | None = None, antecedent_domain: str = "all", include_empty: bool = False, fail_fast: bool = False, budget: int | None = None) -> DataFrame:
    """All rules at or above rho, by antecedent size; with ``fail_fast`` of the first sizes, counted together, that have any."""
    rho = exact(rho)
    test = breaks(rho, strict)
    out, level = prior_rules(baskets, sensitive).where(test if include_empty else F.lit(False)), 1
    while (band := last_of_band(baskets, sensitive, level, max_size, budget))[0] is not None:
        found = rules_between(baskets, sensitive, level, band[0], antecedent_domain).where(test)
        if fail_fast and not found.isEmpty():
            return found
        out, level = out.unionByName(found), band[0] + 1
    return out


def is_safe(baskets: DataFrame, sensitive, rho, **options) -> bool:
    return violations(baskets, sensitive, rho, fail_fast=True, **options).isEmpty()


#: Baskets up to this length list their subsets once for all antecedents; longer ones are searched for each antecedent.
LISTED = 12


def quick_violation(baskets: DataFrame, sensitive, rho) -> DataFrame:
    """Baskets whose remainder beside a sensitive item is so rare that the bound is broken at once: sound, not complete."""
    rho = exact(rho)
    whole = baskets.groupBy("items").agg(F.sum("weight").alias("weight"))
    rows = whole.select("items", "weight", F.explode(F.array_intersect("items", ids(sensitive))).alias("consequent"))
    rest = rows.select(F.array_remove("items", F.col("consequent")).alias("antecedent"), "consequent", F.col("weight").alias("sup_both")).where(F.size("antecedent") > 0)
    # The baskets that gave a remainder hold it: those that are too many already need no search.
    rare = F.col("least") * rho.numerator <= rho.denominator
    counted = rest.withColumn("least", F.sum("sup_both").over(W.partitionBy("antecedent"))).where(rare).drop("least")
    wanted = counted.select("antecedent").distinct()
    listed = subsets(whole.where(F.size("items") <= LISTED)).select(F.col("chosen").alias("antecedent"), "weight", F.lit(False).alias("asked"))
    # Supports of remainders, over baskets that contain them; in longer ones, found through one of their items.
    probe = wanted.withColumn("key", F.element_at("antecedent", 1))
    hold = whole.where(F.size("items") > LISTED).select(F.explode("items").alias("key"), "items", "weight").join(probe, "key").where(F.size(F.array_except("antecedent", "items")) == 0)
    found = listed.unionByName(hold.select("antecedent", "weight", F.lit(False).alias("asked"))).unionByName(wanted.select("antecedent", F.lit(0).cast("long").alias("weight"), F.lit(True).alias("asked")))
    sup = found.groupBy("antecedent").agg(F.sum("weight").alias("sup_ant"), F.max("asked").alias("asked")).where("asked").drop("asked")
    return counted.join(sup.where(F.col("sup_ant") * rho.numerator <= rho.denominator), "antecedent")


def sar_profile(baskets: DataFrame, sensitive, rho, max_size: int | None = None) -> DataFrame:
    """(size, n_sar, n_violating) of each antecedent size."""
    test = breaks(exact(rho))
    out, level = None, 1
    while (band := last_of_band(baskets, sensitive, level, max_size))[0] is not None:
        rows = rules_between(baskets, sensitive, level, band[0]).groupBy(F.size("antecedent").alias("size")).agg(F.count("*").alias("n_sar"), F.count_if(test).alias("n_violating"))
        out = rows if out is None else out.unionByName(rows)
        level = band[0] + 1
    return out if out is not None else baskets.sparkSession.createDataFrame([], "size int, n_sar long, n_violating long")


def group_exposure(baskets: DataFrame, sensitive, k: int) -> DataFrame:
    """Groups of at least k baskets alike in public items, with the share that has each sensitive item."""
    sig = baskets.select(F.array_except("items", ids(sensitive)).alias("signature"), F.array_intersect("items", ids(sensitive)).alias("secret"), "weight")
    size = sig.groupBy("signature").agg(F.sum("weight").alias("group_size")).where(F.col("group_size") >= k)
    hits = sig.select("signature", F.explode("secret").alias("consequent"), "weight").groupBy("signature", "consequent").agg(F.sum("weight").alias("hits"))
    return hits.join(size, "signature").withColumn("share", F.col("hits") / F.col("group_size"))


def attack(baskets: DataFrame, sensitive, known) -> DataFrame:
    """What knowing some of a target's items says about each sensitive item."""
    held = baskets.where(F.size(F.array_except(ids(known), F.col("items"))) == 0)
    total = held.agg(F.sum("weight").alias("n"))
    secret = held.select(F.explode(F.array_intersect("items", ids(set(sensitive) - set(known)))).alias("consequent"), "weight")
    return secret.groupBy("consequent").agg(F.sum("weight").alias("hits")).crossJoin(F.broadcast(total)).select("consequent", "hits", (F.col("hits") / F.col("n")).alias("conf"))
