"""Deletions that one split needs, where few nodes are published and most baskets hold few sensitive items.

Itemsets are counted by their sensitive part: beside one, the nodes of its baskets are bits, and the counts of all
their subsets come from one sum over supersets. An itemset is listed only if a rule of it breaks the bound.
"""

from __future__ import annotations

from fractions import Fraction
from itertools import combinations

import numpy as np

#: Nodes, nodes beside one sensitive part, items of a candidate's baskets, sensitive parts with their baskets, counted
#: subsets and listed violators that one task takes at most.
NODES, BESIDE, ITEMS, PARTS, COUNTS, LISTED = 62, 22, 10_000_000, 1_000_000, 1 << 29, 20_000_000

#: Baskets times nodes of a candidate that one task holds as a table.
CELLS = 200_000_000

#: Up to so many nodes, supports of all their sets are counted once; of more, beside each sensitive part.
ONCE = 20


def over_supersets(counts: np.ndarray) -> np.ndarray:
    """In place: for each set of bits, the sum over the sets that hold it."""
    step = 1
    while step < len(counts):
        halves = counts.reshape(-1, 2, step)
        halves[:, 0] += halves[:, 1]
        step *= 2
    return counts


def spread(bits: list[int]) -> np.ndarray:
    """All sets of the given bits; the k-th has those that are set in k."""
    out = np.zeros(1, dtype=np.int64)
    for b in bits:
        out = np.concatenate([out, out | (1 << b)])
    return out


def loses(rows: list, weights: list[int], heads: set[int], sensitive: frozenset[int], rho: Fraction, picker, max_size: int | None, enough: Fraction) -> list[int] | None:
    """Sensitive items that show that no clean-up costs less than ``enough``; None if the rules looked at do not.

    Only antecedents that are a basket's nodes, with or without its other sensitive items, are looked at. A clean-up without
    a node takes an item of each sensitive part of their violating rules, and parts without a common item cost a victim each.
    """
    flat = np.array([i for items in rows for i in items], dtype=np.int64)
    row = np.repeat(np.arange(len(rows)), [len(items) for items in rows])
    known, at = np.unique(flat, return_inverse=True)
    place = {int(i): k for k, i in enumerate(known)}
    nodes = [picker.price[i] for i in place if i not in sensitive and picker.may(i)]
    if nodes and min(nodes) < enough:
        return None
    cover = np.zeros((len(known), (len(rows) + 7) // 8), dtype=np.uint8)
    np.bitwise_or.at(cover, (at, row >> 3), (128 >> (row & 7)).astype(np.uint8))
    weight = np.array(weights, dtype=np.int64)
    support = lambda held: int(weight[np.unpackbits(held, count=len(rows)).view(bool)].sum())
    out: list[int] = []
    paid, hit = Fraction(0), set()
    for items in sorted(rows, key=len, reverse=True):
        secret = [int(i) for i in items if i in sensitive]
        if not secret or not hit.isdisjoint(secret) or heads.isdisjoint(map(int, items)):
            continue
        bare = np.bitwise_and.reduce(cover[[place[int(i)] for i in items if i not in sensitive]], axis=0)
        for part in [(s,) for s in secret] + ([tuple(secret)] if len(secret) > 1 else []):
            if not hit.isdisjoint(part) or max_size is not None and len(items) - len(secret) + len(part) - 1 > max_size:
                continue
            own = {s: cover[place[s]] for s in part}
            both = support(np.bitwise_and.reduce([bare, *own.values()]))
            if any(both * rho.denominator >= support(np.bitwise_and.reduce([bare, *(c for t, c in own.items() if t != s)])) * rho.numerator for s in part):
                hit |= set(part)
                fit = [s for s in part if picker.may(s)]
                if not fit:
                    return None
                out.append(min(fit, key=lambda s: (picker.price[s], s)))
                paid += picker.price[out[-1]]
                if paid >= enough:
                    return out
    return None


def certain(rows: list, weights: list[int], heads: set[int], sensitive: frozenset[int], rho: Fraction, picker) -> list[int] | None:
    """The victims where any node costs more than all sensitive items together; None where they depend on the order of picks.

    Then no node is ever picked, and an item that follows from nodes alone must go. The others stay if no basket
    has one beside another sensitive item. Each basket's sets of nodes are counted by themselves, for any number of nodes.
    """
    with_item: dict[int, list[int]] = {}
    crowded = set()
    for r, items in enumerate(rows):
        secret = [int(i) for i in items if i in sensitive]
        for s in secret:
            with_item.setdefault(s, []).append(r)
        crowded |= set(secret) if len(secret) > 1 else set()
    place = {n: k for k, n in enumerate(sorted({int(i) for items in rows for i in items} - sensitive))}
    dear = min((picker.price[n] for n in place if picker.may(n)), default=None)
    if not all(map(picker.may, with_item)) or dear is not None and dear <= sum(picker.price[s] for s in with_item) or len(rows) * len(place) > CELLS:
        return None
    cell = np.zeros((len(rows), len(place)), dtype=np.uint8)
    for r, items in enumerate(rows):
        cell[r, [place[i] for i in items if i in place]] = 1
    weight, out = np.array(weights, dtype=np.int64), []
    for s, mine in sorted(with_item.items()):
        must = False
        for whole in (True, False):
            for r in mine:
                nodes = [int(i) for i in rows[r] if i in place]
                if must or heads.isdisjoint(nodes):
                    continue
                if whole:
                    full = cell[:, [place[n] for n in nodes]].all(axis=1)
                    both, own = np.array([weight[mine][full[mine]].sum()]), np.array([weight[full].sum()])
                elif len(nodes) > BESIDE:
                    return None
                else:
                    held = cell[:, [place[n] for n in nodes]] @ (1 << np.arange(len(nodes)))
                    fresh = spread(list(range(len(nodes)))) & sum(1 << k for k, n in enumerate(nodes) if n in heads) != 0
                    both, own = (over_supersets(np.bincount(h, weights=w, minlength=1 << len(nodes)).astype(np.int64))[fresh] for h, w in ((held[mine], weight[mine]), (held, weight)))
                must = bool(((both > 0) & (both * rho.denominator >= own * rho.numerator)).any())
        if must:
            out.append(s)
        elif s in crowded:
            return None
    return out


class SplitRules:
    """The violating itemsets of one candidate, by level; None of them if the limits above are passed."""

    def __init__(self, rows: list, weights: list[int], heads: set[int], sensitive: frozenset[int], rho: Fraction):
        self.nodes = sorted({int(i) for items in rows for i in items} - sensitive)
        if len(self.nodes) > NODES or sum(weights) * max(rho.numerator, rho.denominator) >= 2**53:
            raise OverflowError("too many nodes")
        bit = {n: k for k, n in enumerate(self.nodes)}
        self.pattern = np.array([sum(1 << bit[i] for i in items if i in bit) for items in rows], dtype=np.int64)
        self.weight = np.array(weights, dtype=np.int64)
        self.rows: dict[tuple[int, ...], list[int]] = {}
        held = 0
        for r, items in enumerate(rows):
            secret = sorted(int(i) for i in items if i in sensitive)
            held += 2 ** len(secret) - 1
            if held > PARTS:
                raise OverflowError("too many sensitive items beside each other")
            for k in range(1, len(secret) + 1):
                for part in combinations(secret, k):
                    self.rows.setdefault(part, []).append(r)
        self.heads = sum(1 << bit[h] for h in heads if h in bit)
        self.rho, self.parts = rho, []
        self.all = over_supersets(np.bincount(self.pattern, weights=self.weight, minlength=1 << len(self.nodes)).astype(np.int64)) if len(self.nodes) <= ONCE else None
        part, mask, n = [], [], []
        counted = listed = 0
        for p, mine in self.rows.items():
            union = int(np.bitwise_or.reduce(self.pattern[mine]))
            if not union & self.heads or not self._can_break(p, union):
                continue
            counted += (1 << union.bit_count()) * (len(p) + 1)
            if counted > COUNTS or union.bit_count() > BESIDE:
                raise OverflowError("too many subsets")
            masks, hits = self._broken(p, union)
            if len(masks):
                part.append(np.full(len(masks), len(self.parts), dtype=np.int32))
                mask.append(masks)
                n.append(hits)
                self.parts.append(p)
                listed += len(masks)
                if listed > LISTED:
                    raise OverflowError("too many violators")
        join = lambda arrays, kind: np.concatenate(arrays) if arrays else np.zeros(0, dtype=kind)
        self.part, self.mask, self.n = join(part, np.int32), join(mask, np.int64), join(n, np.uint8)
        width = np.array([len(p) for p in self.parts], dtype=np.int64)
        self.level = (np.bitwise_count(self.mask) + width[self.part] - 1).astype(np.int16) if len(self.part) else np.zeros(0, dtype=np.int16)

    def _can_break(self, part: tuple[int, ...], union: int) -> bool:
        """The union's support is at most the part's; an antecedent's at least what it is beside all nodes."""
        most = int(self.weight[self.rows[part]].sum()) * self.rho.denominator
        for s in part:
            rest = tuple(i for i in part if i != s)
            rows = self.rows[rest] if rest else slice(None)
            least = int(self.weight[rows][self.pattern[rows] & union == union].sum())
            if most >= least * self.rho.numerator:
                return True
        return False

    def _broken(self, part: tuple[int, ...], union: int) -> tuple[np.ndarray, np.ndarray]:
        """(sets of nodes, rules that break the bound) of the itemsets with this sensitive part."""
        bits = [b for b in range(len(self.nodes)) if union >> b & 1]
        masks, place, value = spread(bits), np.array(bits), 1 << np.arange(len(bits))

        def counts(rows):
            own = (self.pattern[rows][:, None] >> place & 1) @ value
            return over_supersets(np.bincount(own, weights=self.weight[rows], minlength=len(masks)).astype(np.int64))

        both, hits = counts(self.rows[part]), np.zeros(len(masks), dtype=np.uint8)
        for s in part:
            rest = tuple(i for i in part if i != s)
            own = self.all[masks] if not rest and self.all is not None else counts(self.rows[rest] if rest else slice(None))
            hits += both * self.rho.denominator >= own * self.rho.numerator
        hits[(both == 0) | (masks & self.heads == 0)] = 0
        found = np.flatnonzero(hits)
        return masks[found], hits[found]

    def victims(self, picker, max_size: int | None = None, enough: Fraction | None = None) -> list[int]:
        """Picks level by level until no rule is left, or until their price is ``enough``."""
        out: list[int] = []
        paid, gone = Fraction(0), 0
        alive = np.ones(len(self.parts), dtype=bool)
        with_item: dict[int, list[int]] = {}
        for t, p in enumerate(self.parts):
            for s in p:
                with_item.setdefault(s, []).append(t)
        for level in np.unique(self.level).tolist():
            if max_size is not None and level > max_size:
                break
            here = np.flatnonzero(self.level == level)
            fresh = True
            while True:
                if fresh:
                    here = here[alive[self.part[here]] & (self.mask[here] & gone == 0)]
                    part, mask, n = self.part[here], self.mask[here], self.n[here]
                    total = np.bincount(part, weights=n, minlength=len(self.parts)).astype(np.int64)
                    beside = np.stack([np.bincount(part, weights=n * (mask >> b & 1), minlength=len(self.parts)) for b in range(len(self.nodes))], axis=1).astype(np.int64)
                    count: dict[int, int] = {}
                    for t in np.flatnonzero(total).tolist():
                        for s in self.parts[t]:
                            count[s] = count.get(s, 0) + int(total[t])
                    by_node, fresh = beside.sum(axis=0), False
                now = {i: c for i, c in count.items() if c} | {i: c for i, c in zip(self.nodes, by_node.tolist()) if c}
                if not now:
                    break
                item = picker.best(now)
                if item is None:
                    raise ValueError("no allowed item breaks the remaining rules")
                out.append(item)
                paid += picker.price[item]
                if enough is not None and paid >= enough:
                    return out
                if item in with_item:
                    for t in with_item[item]:
                        if alive[t]:
                            alive[t] = False
                            for s in self.parts[t]:
                                if total[t]:
                                    count[s] -= int(total[t])
                            by_node = by_node - beside[t]
                else:
                    gone |= 1 << self.nodes.index(item)
                    fresh = True
        return out


def split_victims(rows: list, weights: list[int], heads, sensitive, rho: Fraction, picker, max_size: int | None = None, enough: Fraction | None = None) -> list[int] | None:
    """The picks of one candidate's baskets, None if a limit is passed; with ``enough``, of a loss like that some sensitive items may stand for them."""
    if enough is not None and (found := loses(rows, weights, set(heads), frozenset(sensitive), rho, picker, max_size, enough)) is not None:
        return found
    if max_size is None and (found := certain(rows, weights, set(heads), frozenset(sensitive), rho, picker)) is not None:
        return found
    try:
        return SplitRules(rows, weights, set(heads), frozenset(sensitive), rho).victims(picker, max_size, enough)
    except OverflowError:
        return None
