"""Top-down specialization of a hierarchy combined with selective suppression.

A round evaluates the splits that its bound leaves open side by side, in one scan of the baskets under a
key; only baskets under a candidate and only rules whose antecedent has one of its children are looked
at, since nothing else changes.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.itemsets import exact, ids, lookup, only, touches
from ..sources.baskets import Dataset, fold
from .hierarchy import Cut, Hierarchy
from .rules import band_violators, last_of_band
from .split_rules import ITEMS, split_victims
from .suppress import Mapping, Picker, apply_mapping, few, greedy_victims, level_picks


@dataclass(frozen=True)
class Evaluation:
    node: int
    gain: Fraction
    loss: Fraction
    victims: tuple[int, ...]

    @property
    def net(self) -> Fraction:
        return self.gain - self.loss


def candidate_views(baskets: DataFrame, sensitive: set[int], tree: Hierarchy, cut: Cut, candidates: list[int]) -> DataFrame:
    """(cand, heads, items, weight): the folded baskets under each candidate as its split would publish them.

    The candidate's children lead, ``heads`` of them. One scan serves all candidates: baskets are folded
    with every candidate split, and each view puts the other candidates' children back together.
    """
    above = {c: x for x in candidates for c in tree.children[x]}
    target = cut.published() | {s: s for s in sensitive} | {leaf: c for c in above for leaf in tree.leaves[c]}
    parent = lambda n: F.coalesce(F.get(lookup(above), n - 1), F.lit(0))
    fine = fold(apply_mapping(baskets, target))
    rows = fine.select("items", "weight", F.explode(F.array_remove(F.array_distinct(F.transform("items", parent)), 0)).alias("cand"))
    own = F.filter("items", lambda n: parent(n) == F.col("cand"))
    rest = F.transform(F.filter("items", lambda n: parent(n) != F.col("cand")), lambda n: F.when(parent(n) > 0, parent(n)).otherwise(n))
    views = rows.select("cand", "weight", F.size(own).alias("heads"), F.concat(own, F.array_sort(F.array_distinct(rest))).alias("items"))
    return fold(views, "cand", "heads")


def counted_by_part(views: DataFrame, sensitive: set[int], tree: Hierarchy, picker: Picker, rho: Fraction, max_size: int | None, enough: dict[int, Fraction]) -> dict[int, list[int]]:
    """The victims of the candidates whose baskets one task can count by their sensitive parts; the others are left out."""
    sizes = {r["cand"]: r["n"] for r in views.groupBy("cand").agg(F.sum(F.size("items")).alias("n")).collect()}
    heads = {x: tree.children[x] for x, n in sizes.items() if n <= ITEMS}
    if not heads:
        return {}

    def run(rows):
        x = int(rows["cand"].iloc[0])
        found = split_victims(rows["items"].tolist(), rows["weight"].tolist(), heads[x], sensitive, rho, picker, max_size, enough.get(x))
        return pd.DataFrame({"cand": [x], "victims": [found]})

    # By range, each candidate has a task of its own.
    mine = views.where(F.col("cand").isin(sorted(heads))).select("cand", "items", "weight").repartitionByRange(len(heads), "cand")
    found = mine.groupBy("cand").applyInPandas(run, "cand int, victims array<int>").collect()
    return {r["cand"]: list(r["victims"]) for r in found if r["victims"] is not None}


def evaluate_splits(baskets: DataFrame, sensitive: set[int], tree: Hierarchy, cut: Cut, candidates: list[int], support: dict[int, int], rho: Fraction, max_size: int | None = None, budget: int | None = None, to_end: bool = True) -> list[Evaluation]:
    """Net gain of each split: raw gain less what must then be deleted (selected, not applied).

    ``baskets`` are original folded baskets; ``sensitive`` the surviving sensitive items. Without ``to_end`` the
    victims of a split that gains nothing may stop where their loss has reached its raw gain.
    """
    if not sensitive:
        return [Evaluation(x, tree.split_gain(x, support), Fraction(0), ()) for x in candidates]
    price = {s: Fraction(support[s]) for s in sensitive}
    for n in cut.nodes | {c for x in candidates for c in tree.children[x]}:
        if n not in cut.suppressed:
            price[n] = tree.residual(n, support)
    picker = Picker(price, frozenset(sensitive))
    chosen: dict[int, list[int]] = {x: [] for x in candidates}
    views = whole = candidate_views(baskets, sensitive, tree, cut, candidates).persist()
    # A budget is of itemset rows, which only counting in Spark makes.
    enough = {} if to_end else {x: tree.split_gain(x, support) for x in candidates}
    own = counted_by_part(views, sensitive, tree, picker, rho, max_size, enough) if budget is None else {}
    chosen |= own
    rest = [x for x in candidates if x not in own]
    views = views.where(F.col("cand").isin(rest))
    level = 1
    while rest:
        now = views
        for x in rest:
            if gone := chosen[x]:
                left = F.array_except("items", ids(gone))
                now = now.withColumn("heads", F.when(F.col("cand") == x, F.size(F.array_intersect(left, ids(tree.children[x])))).otherwise(F.col("heads"))).withColumn("items", F.when(F.col("cand") == x, left).otherwise(F.col("items")))
        now = now.where("heads > 0")
        last, deep = last_of_band(now, sensitive, level, max_size, budget, heads="heads")
        if last is None:
            break
        found = band_violators(now, sensitive, rho, level, last, keys=("cand",), heads="heads").persist()
        some = few(found)
        for x in rest:
            mine = None if some is None else [r for r in some if r["cand"] == x]
            chosen[x] += [i for _, i in level_picks(found.where(F.col("cand") == x).drop("cand"), picker, level, last, True, mine)]
        found.unpersist()
        if last == deep:
            break
        level = last + 1
    whole.unpersist()
    return [Evaluation(x, tree.split_gain(x, support), sum((price[v] for v in chosen[x]), Fraction(0)), tuple(chosen[x])) for x in candidates]


def met_by(baskets: DataFrame, tree: Hierarchy, nodes: list[int], changed: set[int]) -> set[int]:
    """The nodes with a leaf in some basket that has a changed item: only their splits must be evaluated again."""
    node = lookup({leaf: n for n in nodes for leaf in tree.leaves[n]})
    hit = baskets.where(touches(F.col("items"), changed)).select(F.explode(F.array_distinct(F.transform("items", lambda i: F.get(node, i - 1)))).alias("node"))
    return {r["node"] for r in hit.distinct().collect()}


def topdown_specialize(data: Dataset, tree: Hierarchy, rho=0.5, *, max_size: int | None = None, allow_suppression: bool = True, budget: int | None = None, after_commit=None, prune_bound: bool = True, reuse: bool = True, batch: int = 8) -> Mapping:
    """Start with everything at the hidden root and take the split of best net gain while it is positive.

    Before that, rules among sensitive items alone are cleared. Without ``allow_suppression`` a
    split is admissible only if it needs no deletion; the initial clearing is kept, as nothing
    in the tree can replace it. ``after_commit(cut, suppressed)`` is called after every step.

    The raw gain bounds the net gain: with ``prune_bound``, splits are evaluated in falling raw gain,
    up to ``batch`` side by side, until no other can be best, and an evaluation ends where its net gain is no longer positive. With ``reuse``, an evaluation stays in use while no basket
    has both a leaf of its node and an item of what was committed since. Both are exact.
    """
    c = data.catalog()
    tree.check_public(c.sensitive)
    rho = exact(rho)
    baskets = data.folded()
    picker = Picker({i: Fraction(n) for i, n in c.support.items()}, c.sensitive)
    alone = fold(baskets.withColumn("items", only(F.col("items"), c.sensitive)))
    gone = {i for _, i in greedy_victims(alone, c.sensitive, rho, picker, max_size=max_size, budget=budget)}
    cut, trace = Cut.initial(tree), [(0, "", Fraction(0), Fraction(0), Fraction(0), sorted(gone))]
    known: dict[int, Evaluation] = {}
    raw: dict[int, Fraction] = {}
    rank = lambda e: (e.net, e.gain, -e.node)
    while True:
        raw |= {n: tree.split_gain(n, c.support) for n in cut.candidates() if n not in raw}
        gain = {n: raw[n] for n in cut.candidates()}
        open_splits = sorted((n for n, g in gain.items() if g > 0 and n not in known), key=lambda n: (-gain[n], n))
        while True:
            fit = [e for e in known.values() if allow_suppression or not e.victims]
            best = max(fit, key=rank, default=None)
            if prune_bound and best is not None:
                open_splits = [n for n in open_splits if gain[n] >= best.net]
            if prune_bound:  # those far below the first are likely to be left out by it
                near = [n for n in open_splits[:batch] if 2 * gain[n] >= gain[open_splits[0]]]
                now, open_splits = near, open_splits[len(near) :]
            else:
                now, open_splits = open_splits, []
            if not now:
                break
            known |= {e.node: e for e in evaluate_splits(baskets, set(c.sensitive) - gone, tree, cut, now, c.support, rho, max_size, budget, to_end=False)}
        if best is None or best.net <= 0:
            break
        del known[best.node]
        # Without a sensitive item no split needs a deletion, and an evaluation no job.
        if known and reuse and c.sensitive - gone - set(best.victims):
            changed = frozenset().union(tree.leaves[best.node], *(tree.leaves.get(v, frozenset([v])) for v in best.victims))
            stale = met_by(baskets, tree, sorted(known), changed)
            known = {n: e for n, e in known.items() if n not in stale and n not in best.victims}
        else:
            known = {}
        cut = cut.split(best.node)
        gone |= {v for v in best.victims if v in c.sensitive}
        cut.suppressed |= {v for v in best.victims if v not in c.sensitive}
        trace.append((len(trace), tree.names[best.node], best.gain, best.loss, best.net, sorted(best.victims)))
        if after_commit is not None:
            after_commit(cut, set(gone))
    live = cut.published()
    hidden = {i for i in c.public if i not in live}
    published = {i: (tree.names[n], tree.loss(n)) for i, n in live.items()}
    return Mapping("topdown_specialize", c, gone | hidden, published, {"rho": rho, "guarantee": "full" if max_size is None else "bounded"}, trace, dict(live))


def local_generalize(baskets: DataFrame, item: int, node: int, predicate) -> DataFrame:
    """Replace an item by a node in some baskets only: the rejected variant."""
    changed = F.array_sort(F.array_distinct(F.transform("items", lambda x: F.when(x == item, F.lit(node)).otherwise(x))))
    return baskets.withColumn("items", F.when(predicate, changed).otherwise(F.col("items")))


def confidence_bounds(baskets: DataFrame, tree: Hierarchy, node: int, consequent: int) -> DataFrame:
    """(leaf, low, high): what the published counts of a node say about each of its leaves' rules.

    Of n baskets with the node and m with the consequent too, a leaf in s baskets keeps at least
    s - (n - m) and at most min(s, m) of the m.
    """
    leaves = ids(tree.leaves[node])
    held = baskets.where(F.arrays_overlap("items", leaves))
    both = held.agg(F.sum("weight").alias("n"), F.sum(F.when(F.array_contains("items", consequent), F.col("weight")).otherwise(0)).alias("m"))
    own = held.select(F.explode(F.array_intersect("items", leaves)).alias("leaf"), "weight").groupBy("leaf").agg(F.sum("weight").alias("s"))
    return own.crossJoin(F.broadcast(both)).select("leaf", (F.greatest(F.lit(0), F.col("s") - F.col("n") + F.col("m")) / F.col("s")).alias("low"), (F.least("s", "m") / F.col("s")).alias("high"))
