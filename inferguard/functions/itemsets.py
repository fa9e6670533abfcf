"""Column functions over itemsets: sorted arrays of distinct item ids."""

from __future__ import annotations

from collections.abc import Iterable
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Id lists up to this length become literals; longer ones are joined as tables.
LITERAL_IDS = 5_000

#: Ids of a list longer than this are looked up one by one; array functions would go through the whole list for each row.
LONG_LIST = 64


def exact(rho: Fraction | float | str) -> Fraction:
    """rho as an exact fraction; decimals are read as written."""
    r = rho if isinstance(rho, Fraction) else Fraction(str(rho))
    if r <= 0:
        raise ValueError("rho must be positive")
    return r


def ids(values: Iterable[int]) -> Column:
    values = sorted(values)
    return F.lit(values).cast("array<int>") if values else F.array().cast("array<int>")


def without(items: Column, gone: Iterable[int]) -> Column:
    gone = sorted(gone)
    if len(gone) > LONG_LIST:
        return F.filter(items, lambda i: ~among(i, gone))
    return F.array_except(items, ids(gone)) if gone else items


def among(item: Column, wanted: Iterable[int]) -> Column:
    return F.coalesce(F.get(lookup(dict.fromkeys(wanted, 1)), item - 1) == 1, F.lit(False))


def only(items: Column, wanted: Iterable[int]) -> Column:
    """The items that are wanted, in their order."""
    wanted = sorted(wanted)
    return F.filter(items, lambda i: among(i, wanted)) if len(wanted) > LONG_LIST else F.array_intersect(items, ids(wanted))


def touches(items: Column, wanted: Iterable[int]) -> Column:
    wanted = sorted(wanted)
    return F.exists(items, lambda i: among(i, wanted)) if len(wanted) > LONG_LIST else F.arrays_overlap(items, ids(wanted))


def u01(*parts: Column) -> Column:
    """Portable uniform number of a key: the first 8 hex digits of its MD5."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *[p.cast("string") for p in parts])), 1, 8), 16, 10).cast("double") / float(2**32)


def seed_level(baskets: DataFrame, *keys: str) -> DataFrame:
    """Level 0: nothing chosen, the whole basket still open."""
    return baskets.select(*keys, "weight", F.array().cast("array<int>").alias("chosen"), F.col("items").alias("tail"))


def expand_level(level: DataFrame, *keys: str) -> DataFrame:
    """Every chosen set grows by one item behind its last: all (k+1)-subsets once, no shuffle."""
    grown = level.select(*keys, "weight", "chosen", "tail", F.posexplode("tail").alias("at", "item"))
    return grown.select(
        *keys, "weight", F.concat("chosen", F.array("item")).alias("chosen"),
        F.slice("tail", F.col("at") + 2, F.size("tail")).alias("tail"),
    )


def subsets(baskets: DataFrame) -> DataFrame:
    """(chosen, weight) of every subset but the empty one of every basket, by the bits of a number; 2**n rows for n items."""
    made = baskets.where(F.size("items") > 0).select("weight", "items", F.explode(F.sequence(F.lit(1), (F.pow(F.lit(2), F.size("items")) - 1).cast("int"))).alias("bits"))
    return made.select(F.filter("items", lambda x, at: F.getbit("bits", at) == 1).alias("chosen"), "weight")


def count_level(baskets: DataFrame, size: int, *keys: str, keep=None, reach=None) -> DataFrame:
    """(chosen, n) of every supported itemset of ``size`` items; one exchange with map-side sums.

    ``reach`` filters unfinished rows (chosen and tail), ``keep`` finished ones.
    """
    level = seed_level(baskets.where(F.size("items") >= size), *keys)
    for k in range(size):
        level = expand_level(level, *keys)
        level = level.where(F.size("tail") >= size - k - 1)
        if reach is not None and k + 1 < size:
            level = level.where(reach)
    if keep is not None:
        level = level.where(keep)
    return level.groupBy(*keys, "chosen").agg(F.sum("weight").alias("n"))


def lookup(values: dict[int, int]) -> Column:
    """array<int> whose element at id - 1 is the id's value, 0 where it has none; one folded literal at any length."""
    top = max(values, default=0)
    return F.split(F.lit(",".join(str(values.get(i, 0)) for i in range(1, top + 1)) or "0"), ",").cast("array<int>")


def count_levels(baskets: DataFrame, low: int, high: int, *keys: str, heads: str | None = None, keep=None) -> DataFrame:
    """(chosen, n) of every supported itemset of ``low`` to ``high`` items, from one pass and one exchange.

    With ``heads``, an itemset must have one of that many leading items of its basket. It then comes first
    in the itemset, so the others are never made. ``keep`` filters itemsets before they are counted.
    """
    held = [*keys, "weight"]
    level = baskets.where(F.size("items") >= low).select(*held, F.array().cast("array<int>").alias("chosen"), F.col("items").alias("tail"), *([heads] if heads else []))
    for k in range(high):
        # 0 leaves an itemset as it is, and closes it; n adds the n-th of its open items.
        first = F.lit(1 if k < low else 0)
        last = F.col(heads) if heads and k == 0 else F.size("tail")
        ways = F.when(last >= first, F.sequence(first, last)).otherwise(F.array().cast("array<int>"))
        level = level.select(*held, "chosen", "tail", F.explode(ways).alias("at"))
        level = level.select(
            *held, F.when(F.col("at") == 0, F.col("chosen")).otherwise(F.concat("chosen", F.array(F.get("tail", F.col("at") - 1)))).alias("chosen"),
            F.when(F.col("at") == 0, F.array().cast("array<int>")).otherwise(F.slice("tail", F.col("at") + 1, F.size("tail"))).alias("tail"),
        )
        if k + 1 < low:
            level = level.where(F.size("tail") >= low - k - 1)
    if keep is not None:
        level = level.where(keep)
    return level.groupBy(*keys, "chosen").agg(F.sum("weight").alias("n"))
