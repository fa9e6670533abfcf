"""Suppression: level-wise greedy, its variants, select-only mode, and the baselines."""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.itemsets import exact, ids, without
from ..sources.baskets import Catalog, Dataset, fold
from .pair_picks import pair_picks
from .rules import band_violators, breaks, is_safe, last_of_band, sensitive_rules

#: Violating itemsets up to this many are picked over on the driver, beyond it by Spark jobs.
COLLECT_LIMIT = 200_000

#: Items whose violators a Spark job counts together.
FRONT = 256


@dataclass
class Mapping:
    """What becomes of every item, and under which guarantee."""

    method: str
    catalog: Catalog
    suppressed: set[int]
    published: dict[int, tuple[str, Fraction]] = field(default_factory=dict)  # generalized items: name, loss
    options: dict = field(default_factory=dict)
    trace: list[tuple] = field(default_factory=list)
    target: dict[int, int] = field(default_factory=dict)  # item -> published node

    def loss_of(self, item: int) -> Fraction:
        return Fraction(1) if item in self.suppressed else self.published.get(item, ("", Fraction(0)))[1]

    def avg_loss(self) -> Fraction:
        s = self.catalog.support
        total = sum(s.values())
        return sum((self.loss_of(i) * n for i, n in s.items()), Fraction(0)) / total if total else Fraction(0)

    def table(self, spark: SparkSession) -> DataFrame:
        c, rows = self.catalog, []
        for i, name in sorted(c.names.items()):
            gone, general = i in self.suppressed, self.published.get(i)
            reason = "suppressed" if gone else "generalized" if general and general[1] > 0 else "kept"
            rows.append((name, i in c.sensitive, None if gone else general[0] if general else name, reason, c.support[i], float(self.loss_of(i))))
        return spark.createDataFrame(rows, "item string, is_sensitive boolean, published_as string, reason string, support long, loss double")

    def apply(self, baskets: DataFrame) -> DataFrame:
        """Published baskets of node ids: deleted items are gone everywhere, the others replaced everywhere."""
        return apply_mapping(baskets, {i: self.target.get(i, i) for i in self.catalog.names if i not in self.suppressed})


def apply_mapping(baskets: DataFrame, target: dict[int, int]) -> DataFrame:
    """Replace ids by ``target``; ids it leaves out are deleted. Equal results within a basket merge."""
    top = max(target, default=0)
    if top <= 5_000:
        table = F.lit([target.get(i, 0) for i in range(1, top + 1)] or [0]).cast("array<int>")
        return baskets.withColumn("items", F.array_sort(F.array_distinct(F.array_remove(F.transform("items", lambda x: F.coalesce(F.get(table, x - 1), F.lit(0))), 0))))
    spark = baskets.sparkSession
    pairs = spark.createDataFrame(sorted(target.items()), "item int, node int")
    rest = [c for c in baskets.columns if c != "items"]
    keyed = baskets.withColumn("row", F.monotonically_increasing_id())
    back = keyed.select("row", F.explode("items").alias("item")).join(pairs, "item").groupBy("row").agg(F.array_sort(F.collect_set("node")).alias("items"))
    return keyed.drop("items").join(back, "row", "left").select(*rest, F.coalesce("items", F.array().cast("array<int>")).alias("items"))


@dataclass(frozen=True)
class Picker:
    """One comparator for every selection: payoff, rules, sensitive first, id."""

    price: dict[int, Fraction]  # loss if the item goes; zero never enters
    sensitive: frozenset[int]
    allowed: str = "any"

    def may(self, item: int) -> bool:
        return self.price.get(item, 0) > 0 and (self.allowed == "any" or (item in self.sensitive) == (self.allowed == "sensitive"))

    def rank(self, item: int, count: int) -> tuple:
        return Fraction(count) / self.price[item], count, item in self.sensitive, -item

    def best(self, counts: dict[int, int]) -> int | None:
        found = [i for i, c in counts.items() if c > 0 and self.may(i)]
        return max(found, key=lambda i: self.rank(i, counts[i]), default=None)

    def ranked(self, counts: dict[int, int]) -> list[int]:
        """Every item that may go, best first."""
        return sorted((i for i, c in counts.items() if c > 0 and self.may(i)), key=lambda i: self.rank(i, counts[i]), reverse=True)

    def picks(self, violators: list[tuple[tuple[int, ...], int]], refresh: bool = True) -> list[int]:
        """Victims in order, until every violating itemset has one."""
        left, out = violators, []

        def count():
            c: dict[int, int] = {}
            for itemset, n in left:
                for i in itemset:
                    c[i] = c.get(i, 0) + n
            return c

        first = count()
        while left:
            now = count()
            item = self.best(now if refresh else {i: n for i, n in first.items() if now.get(i)})
            if item is None:
                raise ValueError("no allowed item breaks the remaining rules")
            out.append(item)
            left = [(s, n) for s, n in left if item not in s]
        return out


def violators_at(baskets: DataFrame, sensitive, rho: Fraction, size: int, strict: bool = True) -> DataFrame:
    """(itemset, n_rules): the union of each violating rule, folded; payoff needs no more."""
    return sensitive_rules(baskets, sensitive, size).where(breaks(rho, strict)).groupBy("itemset").agg(F.count("*").alias("n_rules"))


def _distributed_picks(found: DataFrame, picker: Picker, refresh: bool) -> list[int]:
    """As Picker.picks, with the violators left in Spark: two small aggregates for several picks.

    The best items make a front, and violators are counted by what they hold of it. Counts only fall, so a
    pick from the front stands while it ranks above what any other item had when the front was made.
    """
    found, out, first = found.persist(), [], None
    while True:
        left = found.where(~F.arrays_overlap("itemset", ids(out)))
        now = {r["i"]: r["n"] for r in left.select(F.explode("itemset").alias("i"), "n_rules").groupBy("i").agg(F.sum("n_rules").alias("n")).collect()}
        if not now:
            found.unpersist()
            return out
        first = first or now
        ranked = picker.ranked(now if refresh else {i: n for i, n in first.items() if i in now})
        if not ranked:
            raise ValueError("no allowed item breaks the remaining rules")
        front, some = ranked[:FRONT], None
        while some is None:
            held = left.select(F.array_intersect("itemset", ids(front)).alias("itemset"), "n_rules").where(F.size("itemset") > 0)
            some = few(held.groupBy("itemset").agg(F.sum("n_rules").alias("n_rules")))
            front = front if some is not None else front[: len(front) // 2]
        rest = [(tuple(r["itemset"]), r["n_rules"]) for r in some]
        floor = ranked[len(front)] if len(front) < len(ranked) else None
        while rest:
            counts: dict[int, int] = {}
            for itemset, n in rest:
                for i in itemset:
                    counts[i] = counts.get(i, 0) + n
            counts = counts if refresh else {i: first[i] for i in counts}
            item = picker.best(counts)
            if refresh and floor is not None and picker.rank(item, counts[item]) < picker.rank(floor, now[floor]):
                break
            out.append(item)
            rest = [(t, n) for t, n in rest if item not in t]


def few(found: DataFrame) -> list | None:
    """All rows, if they are at most COLLECT_LIMIT."""
    some = found.limit(COLLECT_LIMIT + 1).collect()
    return some if len(some) <= COLLECT_LIMIT else None


def level_picks(found: DataFrame, picker: Picker, low: int, high: int, refresh: bool, some: list | None) -> list[tuple[int, int]]:
    """(level, item) picks over violators of several sizes: each size meets what earlier picks left of it.

    ``some`` are all of ``found`` where they are few; otherwise they stay in Spark.
    """
    out: list[tuple[int, int]] = []
    for level in range(low, high + 1):
        gone = {i for _, i in out}
        if some is not None:
            left = [(tuple(r["itemset"]), r["n_rules"]) for r in some if len(r["itemset"]) == level + 1 and gone.isdisjoint(r["itemset"])]
            picks = picker.picks(left, refresh)
        else:
            picks = _distributed_picks(found.where((F.size("itemset") == level + 1) & ~F.arrays_overlap("itemset", ids(gone))), picker, refresh)
        out += [(level, i) for i in picks]
    return out


def greedy_victims(baskets: DataFrame, sensitive, rho: Fraction, picker: Picker, refresh: bool = True, strict: bool = True, max_size: int | None = None, budget: int | None = None, include_empty: bool = False) -> list[tuple[int, int]]:
    """(level, item) picks. Cleaned levels stay clean: deleting an item changes no other confidence."""
    out: list[tuple[int, int]] = []
    alive = set(sensitive)
    if include_empty:
        total = baskets.agg(F.sum("weight")).first()[0] or 0
        own = baskets.select(F.explode("items").alias("i"), "weight").groupBy("i").agg(F.sum("weight").alias("n")).collect()
        hot = [((r["i"],), 1) for r in own if r["i"] in alive and (r["n"] * rho.denominator >= total * rho.numerator)]
        out += [(0, i) for i in picker.picks(hot, refresh)]
    level = 1
    while True:
        gone = [i for _, i in out]
        alive -= set(gone)
        if not alive:
            return out
        now = fold(baskets.withColumn("items", without(F.col("items"), gone))).persist()
        last, deep = last_of_band(now, alive, level, max_size, budget)
        if last is not None:
            own = pair_picks(now, alive, rho, picker, level, refresh, strict) if level == last <= 2 else None
            if own is not None:
                out += [(level, i) for i in own]
            else:
                found = band_violators(now, alive, rho, level, last, strict).persist()
                out += level_picks(found, picker, level, last, refresh, few(found))
                found.unpersist()
        now.unpersist()
        if last is None or last == deep:
            return out
        level = last + 1


def greedy_suppress(data: Dataset, rho=0.5, *, refresh: bool = True, strict: bool = True, max_size: int | None = None, victims: str = "any", budget: int | None = None, include_empty: bool = False) -> Mapping:
    """Delete items, best payoff first, level by level, until no rule reaches rho.

    ``max_size`` bounds the adversary's knowledge and the guarantee with it; ``victims`` may be
    'any', 'sensitive' or 'public'; ``budget`` bounds the itemset rows of a level.
    """
    c = data.catalog()
    picker = Picker({i: Fraction(n) for i, n in c.support.items()}, c.sensitive, victims)
    picks = greedy_victims(data.folded(), c.sensitive, exact(rho), picker, refresh, strict, max_size, budget, include_empty)
    return Mapping("greedy_suppress", c, {i for _, i in picks}, options={"rho": exact(rho), "guarantee": "full" if max_size is None else "bounded", "max_size": max_size}, trace=picks)


def hide_all_sensitive(data: Dataset) -> Mapping:
    c = data.catalog()
    return Mapping("hide_all_sensitive", c, set(c.sensitive), options={"guarantee": "full"})


def exhaustive_suppress(data: Dataset, rho=0.5, max_items: int = 16) -> Mapping:
    """The safe subset of least loss among all 2 ** items, cheapest first; for tiny universes."""
    c = data.catalog()
    if len(c.names) > max_items:
        raise ValueError(f"more than {max_items} items")
    baskets = data.folded().collect()
    items = sorted(c.names)
    subsets = sorted(range(1 << len(items)), key=lambda m: (sum(c.support[i] for k, i in enumerate(items) if m >> k & 1), m))
    for m in subsets:
        gone = {i for k, i in enumerate(items) if m >> k & 1}
        if _safe_small([(set(r["items"]) - gone, r["weight"]) for r in baskets], c.sensitive, exact(rho)):
            return Mapping("exhaustive_suppress", c, gone, options={"rho": exact(rho), "guarantee": "full"})
    raise AssertionError("deleting everything is always safe")


def _safe_small(baskets: list[tuple[set[int], int]], sensitive, rho: Fraction) -> bool:
    """Guarantee check of a handful of baskets without a job per subset."""
    from itertools import combinations

    count: dict[tuple[int, ...], int] = {}
    for items, w in baskets:
        for k in range(1, len(items) + 1):
            for s in combinations(sorted(items), k):
                count[s] = count.get(s, 0) + w
    return not any(n * rho.denominator >= count[tuple(i for i in s if i != a)] * rho.numerator for s, n in count.items() if len(s) > 1 for a in s if a in sensitive)


def partial_suppress(baskets: DataFrame, item: int, predicate) -> DataFrame:
    """Delete an item from some baskets only: the rejected variant, which makes false rules."""
    return baskets.withColumn("items", F.when(predicate, F.array_remove("items", F.lit(item))).otherwise(F.col("items")))


def false_rules(original: DataFrame, published: DataFrame, sensitive, size: int = 1) -> DataFrame:
    """Rules of the published data whose confidence is not the original one."""
    was = sensitive_rules(original, sensitive, size).select("antecedent", "consequent", F.col("conf").alias("true_conf"))
    now = sensitive_rules(published, sensitive, size).select("antecedent", "consequent", "conf")
    return now.join(was, ["antecedent", "consequent"], "left").where("true_conf is null or abs(conf - true_conf) > 1e-12")


def best_of(mappings: list[Mapping]) -> Mapping:
    """The mapping of least loss; each should be reported on its own as well."""
    return min(mappings, key=lambda m: m.avg_loss())


def verified(data: Dataset, mapping: Mapping, rho=0.5) -> bool:
    return is_safe(fold(mapping.apply(data.baskets)), mapping.catalog.sensitive - mapping.suppressed, rho)
