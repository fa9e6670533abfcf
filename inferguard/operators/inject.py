"""Randomization baseline: keep a random subset of a basket, then inject absent items."""

from __future__ import annotations

from math import exp, lgamma, log, log1p

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.itemsets import exact, ids, u01


def beta_from_rho(rho) -> float:
    return float(1 - exact(rho))


def keep_binomial(baskets: DataFrame, beta: float, seed: str = "k42") -> DataFrame:
    """Each item stays with probability 1 - beta; ``kept`` beside the basket."""
    return baskets.withColumn("kept", F.filter("items", lambda x: u01(F.lit(seed), F.col("basket_id"), x) < 1 - beta))


def keep_sized(baskets: DataFrame, sizes: list[float], seed: str = "k42") -> DataFrame:
    """``sizes[j]`` is the probability of keeping j items (more than a basket has: all of it)."""
    u = u01(F.lit(f"{seed}n"), F.col("basket_id"))
    j, total = F.lit(len(sizes)), 1.0
    for k in range(len(sizes) - 1, -1, -1):
        total = sum(sizes[: k + 1])
        j = F.when(u < total, k).otherwise(j)
    order = F.array_sort(F.transform("items", lambda x: F.struct(u01(F.lit(seed), F.col("basket_id"), x).alias("u"), x.alias("x"))))
    return baskets.withColumn("kept", F.array_sort(F.transform(F.slice(order, 1, F.least(j, F.size("items"))), lambda s: s["x"])))


def binomial_steps(n: int, beta: float, edge: float = 1e-15) -> tuple[int, list[float]]:
    """(least, cdf): the distribution function of Binomial(n, beta) from ``least`` on, without tails below ``edge``."""
    if n == 0 or beta <= 0:
        return 0, [1.0]
    if beta >= 1:
        return n, [1.0]
    logs = [lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1) + k * log(beta) + (n - k) * log1p(-beta) for k in range(n + 1)]
    total, least, out = 0.0, None, []
    for k, x in enumerate(logs):
        total += exp(x)
        if least is None and total > edge:
            least = k
        if least is not None:
            out.append(total)
        if total > 1 - edge:
            break
    return least or 0, out


def inject(kept: DataFrame, universe: list[int], beta: float, how: str = "bernoulli", seed: str = "i42") -> DataFrame:
    """``noisy``: the kept items and absent ones, each with probability beta.

    'bernoulli' tests every absent item. 'counted' draws how many from the binomial distribution
    by its inverse, then takes the first that many different absent items of a random sequence
    over the universe, so its work follows the output; only where the sequence ends too early
    (it is three times as long, and 40) are a basket's absent items put in random order. The
    tables of the distribution are one for each basket size.
    """
    if how == "bernoulli":
        added = F.filter(F.array_except(ids(universe), F.col("items")), lambda x: u01(F.lit(seed), F.col("basket_id"), x) < beta)
        return kept.withColumn("noisy", F.array_sort(F.concat("kept", added)))
    longest = kept.agg(F.max(F.size("items"))).first()[0] or 0
    steps = [binomial_steps(max(0, len(universe) - m), beta) for m in range(longest + 1)]
    least = F.element_at(F.lit([n for n, _ in steps]), F.size("items") + 1)
    cdf = F.element_at(F.array(*[F.lit(c) for _, c in steps]), F.size("items") + 1)
    u = u01(F.lit(f"{seed}a"), F.col("basket_id"))
    rows = kept.withColumn("many", least + F.size(F.filter(cdf, lambda c: c <= u)))
    table = ids(universe)
    place = lambda k: (F.floor(u01(F.lit(f"{seed}b"), F.col("basket_id"), k) * len(universe)) + 1).cast("int")
    drawn = F.transform(F.sequence(F.lit(1), 3 * F.col("many") + 40), lambda k: F.element_at(table, place(k)))
    rows = rows.withColumn("drawn", F.when(F.col("many") > 0, F.array_except(F.array_distinct(drawn), F.col("items"))).otherwise(F.array().cast("array<int>")))
    mixed = F.array_sort(F.transform(F.array_except(table, F.col("items")), lambda x: F.struct(F.xxhash64(F.lit(seed), F.col("basket_id"), x).alias("u"), x.alias("x"))))
    added = F.slice(F.when(F.size("drawn") >= F.col("many"), F.col("drawn")).otherwise(F.transform(mixed, lambda s: s["x"])), 1, F.col("many"))
    return rows.withColumn("noisy", F.array_sort(F.concat("kept", added))).drop("many", "drawn")


def keep_and_inject(baskets: DataFrame, universe: list[int], beta: float, size_dist="binomial", how: str = "bernoulli") -> DataFrame:
    kept = keep_binomial(baskets, beta) if size_dist == "binomial" else keep_sized(baskets, list(size_dist))
    return inject(kept, universe, beta, how)
