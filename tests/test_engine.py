"""Worked values, brute-force comparisons, invariants and edge cases of the engine."""

import random
from collections import Counter
from fractions import Fraction
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from inferguard.functions.itemsets import count_level, count_levels, exact
from inferguard.operators import inject, loss, pair_picks, publish, rules, specialize, split_rules, suppress
from inferguard.operators.hierarchy import Hierarchy
from inferguard.plans import bruteforce as bf
from inferguard.plans.workloads import tree_of
from inferguard.sources import baskets as src


def names(data, ids):
    return {data.catalog().names[i] for i in ids}


def test_worked_supports_and_trie(spark):
    t = src.table_1(spark)
    assert {r["item"]: r["support"] for r in t.items.collect()} == {"a1": 3, "a2": 3, "b1": 1, "b2": 4, "alpha": 2, "gamma": 3}
    sizes = [count_level(t.folded(), k).count() for k in range(1, 6)]
    assert sum(sizes) + 1 == 37 and sizes[4] == 1
    assert [tuple(r) for r in rules.sar_profile(t.folded(), t.catalog().sensitive, 0.5).orderBy("size").collect()] == [(1, 9, 8), (2, 12, 12), (3, 8, 8), (4, 2, 2)]


@pytest.mark.parametrize("rho, expected", [("0.5", Fraction(5, 16)), ("0.7", Fraction(3, 16))])
def test_worked_losses(spark, rho, expected):
    t = src.table_1(spark)
    for m in (suppress.greedy_suppress(t, rho), specialize.topdown_specialize(t, tree_of(t, 2), rho), suppress.exhaustive_suppress(t, rho)):
        assert m.avg_loss() == expected
        assert suppress.verified(t, m, rho)


def random_world(seed, n=40):
    import random

    r = random.Random(seed)
    items = [f"i{k:02d}" for k in range(9)]
    return {b: " ".join(r.sample(items, r.randint(1, 4))) for b in range(n)}


@pytest.mark.parametrize("seed", [1, 2])
def test_methods_match_brute_force(spark, seed):
    rows = random_world(seed)
    secret = "i01 i04 i06"
    data = src.literal(spark, rows, secret)
    world = bf.World([b.split() for b in rows.values()], sensitive=secret.split())
    for rho in (Fraction(1, 2), Fraction(4, 5)):
        m = suppress.greedy_suppress(data, rho)
        assert names(data, m.suppressed) == set(bf.suppress(world, rho))
        m = specialize.topdown_specialize(data, tree_of(data, 4), rho)
        assert m.avg_loss() == world.average(bf.specialize(world, rho)[0])
        assert suppress.verified(data, m, rho)


def test_distributed_picks_agree(spark, monkeypatch):
    data = src.literal(spark, random_world(3), "i01 i04 i06")
    want = suppress.greedy_suppress(data, 0.5).suppressed
    monkeypatch.setattr(suppress, "COLLECT_LIMIT", 1)
    assert suppress.greedy_suppress(data, 0.5).suppressed == want


@pytest.mark.parametrize("front", [1, 3, 64])
@pytest.mark.parametrize("refresh", [True, False])
def test_picks_of_a_front_agree(spark, monkeypatch, front, refresh):
    monkeypatch.setattr(suppress, "FRONT", front)
    rng = random.Random(front)
    rows = sorted({tuple(sorted(rng.sample(range(1, 25), 3))): rng.randint(1, 3) for _ in range(60)}.items())
    picker = suppress.Picker({i: Fraction(rng.randint(1, 9)) for i in range(1, 25)}, frozenset(range(1, 9)))
    found = spark.createDataFrame([(list(s), n) for s, n in rows], "itemset array<int>, n_rules long")
    assert suppress._distributed_picks(found, picker, refresh) == picker.picks(rows, refresh)


def test_picks_share_their_jobs(spark, monkeypatch):
    found = spark.createDataFrame([([i, i + 100], i) for i in range(1, 41)], "itemset array<int>, n_rules long")
    picker = suppress.Picker({i: Fraction(1) for i in range(1, 41)}, frozenset(range(1, 41)))
    asked, collect = [], type(found).collect
    monkeypatch.setattr(type(found), "collect", lambda df: (asked.append(1), collect(df))[1])
    assert suppress._distributed_picks(found, picker, True) == list(range(40, 0, -1))
    assert len(asked) <= 4


def test_levels_together_match_levels_apart(spark, monkeypatch):
    data = src.literal(spark, random_world(4), "i01 i04 i06")
    baskets = data.folded()
    together = {tuple(r["chosen"]): r["n"] for r in count_levels(baskets, 2, 4).collect()}
    apart = {tuple(r["chosen"]): r["n"] for k in (2, 3, 4) for r in count_level(baskets, k).collect()}
    assert together == apart
    headed = baskets.withColumn("lead", F.least(F.size("items"), F.lit(1)))
    brute = Counter()
    for r in baskets.collect():
        for k in (1, 2):
            for rest in combinations(r["items"][1:], k - 1):
                brute[(r["items"][0], *rest)] += r["weight"]
    assert {tuple(r["chosen"]): r["n"] for r in count_levels(headed, 1, 2, heads="lead").collect()} == brute
    want = suppress.greedy_suppress(data, 0.5)
    monkeypatch.setattr(rules, "BAND", 0)
    assert suppress.greedy_suppress(data, 0.5).trace == want.trace


def test_bound_and_reuse_change_nothing(spark, monkeypatch):
    # Two halves that share no basket: what is committed in one leaves evaluations of the other in use.
    rows = {b: t if b < 20 else t.replace("i", "j") for b, t in random_world(5).items()}
    data = src.literal(spark, rows, "i01 j04")
    tree = tree_of(data, 2)
    want = specialize.topdown_specialize(data, tree, 0.5, prune_bound=False, reuse=False)
    calls, plain = [], specialize.evaluate_splits
    monkeypatch.setattr(specialize, "evaluate_splits", lambda *a, **k: calls.append(a[4]) or plain(*a, **k))
    assert specialize.topdown_specialize(data, tree, 0.5, batch=1).trace == want.trace
    fewer = sum(map(len, calls))
    calls.clear()
    assert specialize.topdown_specialize(data, tree, 0.5, prune_bound=False, reuse=False).trace == want.trace
    assert fewer < sum(map(len, calls))
    monkeypatch.setattr(rules, "BAND", 0)
    monkeypatch.setattr(suppress, "COLLECT_LIMIT", 1)
    assert specialize.topdown_specialize(data, tree, 0.5).trace == want.trace


def test_more_consequents_never_exceed_one():
    baskets = Counter({frozenset(b.split()): 1 for b in src.TABLE_1.values()})
    one, two, three = (bf.levels(baskets, k) for k in (1, 2, 3))
    for s, n in three.items():
        if {"alpha", "gamma"} <= s:
            (rest,) = s - {"alpha", "gamma"}
            base = one[frozenset([rest])]
            assert Fraction(n, base) <= min(Fraction(two[frozenset([rest, a])], base) for a in ("alpha", "gamma"))


def test_rare_items(spark):
    many = {b: "milk" for b in range(50)} | {50: "milk secret"}
    assert rules.is_safe(src.literal(spark, many, "secret").folded(), {2}, 0.5)
    together = {b: "milk" for b in range(50)} | {50: "pen secret", 51: "pen secret"}
    t = src.literal(spark, together, "secret")
    assert not rules.is_safe(t.folded(), t.catalog().sensitive, 0.5)
    assert rules.quick_violation(t.folded(), t.catalog().sensitive, 0.5).count() == 1


def test_covers(spark):
    t = src.table_1(spark)
    by = {v: k for k, v in t.catalog().names.items()}
    sets = spark.createDataFrame([([by["a1"], by["b2"]],), ([by["a2"], by["b1"]],)], "itemset array<int>")
    assert sorted(r["tx_support"] for r in rules.intersect_covers(rules.covers(t.baskets), sets).collect()) == [0, 3]
    assert sorted(r["tx_support"] for r in rules.support(t.baskets, sets).collect()) == [0, 3]


def test_global_suppression_changes_no_other_rule(spark):
    data = src.literal(spark, random_world(4), "i01 i04")
    m = suppress.Mapping("given", data.catalog(), {3})
    assert suppress.false_rules(data.folded(), src.fold(m.apply(data.baskets)), data.catalog().sensitive - {3}).isEmpty()


def test_hierarchy_rules():
    h = Hierarchy.fanout({i: str(i) for i in range(1, 6)}, 4)
    assert h.size == 5 and h.loss(h.root) == 1 and all(len(c) > 1 for c in h.children.values())
    with pytest.raises(ValueError):
        h.check_public({1})
    assert loss.lowest_common(h, [1, 2]) == h.parent[1]
    single = Hierarchy.fanout({1: "x"}, 4)
    assert single.children[single.root] == (1,)


def test_inject_loss_by_hand(spark):
    h = Hierarchy.fanout({i: str(i) for i in range(1, 9)}, 4)
    rows = spark.createDataFrame([([1, 2], [1, 3], 1), ([1, 5], [1, 5], 1), ([4], [8], 2)], "items array<int>, noisy array<int>, weight long")
    assert loss.inject_loss(rows, h).first()["avg_loss"] == pytest.approx((0.5 + 0 + 2 * 1) / 6)


def test_randomization_keeps_and_adds(spark):
    data = src.literal(spark, random_world(5), "i01")
    noisy = inject.keep_and_inject(data.baskets, sorted(data.catalog().names), 0.0)
    assert noisy.where("noisy != items").isEmpty()
    noisy = inject.keep_sized(data.baskets, [0.0, 1.0])
    assert noisy.where(F.size("kept") != 1).isEmpty()


def test_edges(spark):
    with pytest.raises(ValueError):
        exact(0)
    nothing = src.literal(spark, {1: "a b", 2: "a"}, "")
    assert not suppress.greedy_suppress(nothing).suppressed
    everything = src.literal(spark, {1: "a b", 2: "a b"}, "a b")
    assert suppress.verified(everything, suppress.greedy_suppress(everything))
    empty = src.encode(spark.createDataFrame([], "basket long, item string"))
    assert suppress.greedy_suppress(empty).avg_loss() == 0
    nulls = src.encode(spark.createDataFrame([(1, None), (1, "a"), (None, "b"), (1, "a")], "basket long, item string"))
    assert [r["items"] for r in nulls.baskets.collect()] == [[1]]
    with pytest.raises(ValueError):
        src.encode(spark.createDataFrame([(1, "a")], "basket long, item string"), spark.createDataFrame([("a", True), ("a", False)], "item string, is_sensitive boolean"))


def test_publish_refuses(spark, tmp_path):
    t = src.table_1(spark)
    with pytest.raises(publish.Unsafe):
        publish.publish(t, suppress.Mapping("none", t.catalog(), set()), 0.5, str(tmp_path / "bad"))
    publish.publish(t, suppress.greedy_suppress(t), 0.5, str(tmp_path / "good"))
    assert spark.read.parquet(str(tmp_path / "good/baskets")).count() == 5


def test_level_budget(spark):
    t = src.table_1(spark)
    with pytest.raises(rules.LevelBudgetExceeded):
        suppress.greedy_suppress(t, budget=1)


def test_entry_without_training_data_operators(monkeypatch):
    import importlib
    import sys

    for name in [n for n in sys.modules if n.startswith("inferguard.llm") or n in ("corpus_pipeline", "__spark_entry__")]:
        monkeypatch.delitem(sys.modules, name)
    monkeypatch.setitem(sys.modules, "corpus_pipeline", None)
    entry = importlib.import_module("__spark_entry__")
    assert "s_greedy" in entry.queries() and not any(n.startswith("op1_") for n in entry.queries())
    sys.modules.pop("__spark_entry__")


def test_queries_read_every_basket(spark, monkeypatch):
    from inferguard.plans import queries

    sf = "/root/testdata/sf0.001"
    occurrences = src.order_items(spark, sf).distinct().count()
    total = lambda name: queries.REGISTRY[name](spark, sf).agg(F.sum("support")).first()[0]
    assert total("m_item_support_whole") == occurrences > total("m_item_support")

    class Seen(Exception):
        pass

    def seen(*_, max_len=5, **__):
        raise Seen(max_len)

    monkeypatch.setattr(src, "dataset", seen)
    short = set()
    for name, f in queries.REGISTRY.items():
        if not name.startswith(("w_", "x_")):
            try:
                f(spark, sf) if name[:2] in ("m_", "l_", "s_", "t_", "u_", "r_") or name in queries.SHORT or name.endswith("_whole") else None
            except Seen as e:
                short |= {name} if e.args[0] is not None else set()
    assert short == set(queries.SHORT)


def test_every_grid_point_is_registered(spark, monkeypatch):
    from inferguard.plans import queries, workloads

    seen = []

    def point(name, spark, sf_dir, *, param, value, **options):
        seen.append((name, param, value))
        return []

    monkeypatch.setattr(workloads, "run_point", point)
    monkeypatch.setattr(queries, "losses_only", lambda df: df)
    for name, f in queries.REGISTRY.items():
        if name.startswith("w_") and name not in ("w_lenfilter", "w_prefix"):
            f(spark, "nowhere")
    assert {(name, param, str(value)) for name, points in workloads.GRIDS.items() for param, value, _ in points} == set(seen)
    assert {"w_length_none", "w_length_e5", "w_length_e6", "w_inject_rho_0_3", "w_inject_5", "w_dataset_e1", "w_domain_64"} <= set(queries.REGISTRY)


def test_registered_workloads_answer_at_any_size(spark, monkeypatch):
    from inferguard.plans import queries, workloads

    whole = workloads.run_point

    def small(*args, budget=1, **options):  # stands for a table beyond the default budget
        return whole(*args, budget=budget, **options)

    monkeypatch.setattr(workloads, "dataset", lambda *_: src.table_1(spark))
    monkeypatch.setattr(workloads, "run_point", small)
    rows = queries.REGISTRY["w_rho_0_5"](spark, "nowhere").collect()
    assert len(rows) == 3 and all(r["avg_loss"] is not None for r in rows)


def test_rules_of_every_length(spark):
    from inferguard.operators import mining

    data = src.literal(spark, {b: "a b c d e" for b in range(3)} | {3: "a b", 4: "f g h i j k"}, "")
    mined = {(tuple(r["antecedent"]), r["consequent"]): r["support"] for r in mining.mine_rules(data.folded(), 3, 0.1).collect()}
    assert len(mined) == sum(k * n for k, n in ((2, 10), (3, 10), (4, 5), (5, 1))) and mined[(1, 2, 3, 4), 5] == 3
    kept = mining.preserved(data.folded(), data.folded(), 3, 0.1).first()
    assert kept["n_original"] == kept["n_kept"] == len(mined)
    other = src.literal(spark, {b: "a b c d e" for b in range(4)} | {4: "f g h i j k"}, "")
    untrue = mining.untrue(mining.mine_rules(other.folded(), 3, 0.1), data.folded(), 3)
    assert any(len(r["antecedent"]) == 4 for r in untrue.collect())


def test_quick_reject_against_plain_loops(spark, monkeypatch):
    rows = random_world(6, 60) | {100: " ".join(f"i{k:02d}" for k in range(8)), 101: "i01 i04"}
    data = src.literal(spark, rows, "i01 i04 i06")
    secret, whole = data.catalog().sensitive, [(frozenset(r["items"]), r["weight"]) for r in data.folded().collect()]
    want = set()
    for b, n in whole:
        for s in b & secret:
            held = sum(w for o, w in whole if b - {s} <= o)
            if len(b) > 1 and held <= 2:
                want.add((tuple(sorted(b - {s})), s, n, held))
    found = lambda: {(tuple(r["antecedent"]), r["consequent"], r["sup_both"], r["sup_ant"]) for r in rules.quick_violation(data.folded(), secret, 0.5).collect()}
    assert len(want) > 5 and found() == want
    for longest in (0, 3):
        monkeypatch.setattr(rules, "LISTED", longest, raising=False)
        assert found() == want


def test_quick_reject_meets_no_basket_in_pairs(spark):
    """Baskets that share an item are not joined with every remainder that has it."""
    rows = {n: " ".join(["a", "s", *(f"i{k:02d}" for k in range(9) if n >> k & 1)]) for n in range(512)}
    data = src.literal(spark, rows, "s")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        df = rules.quick_violation(data.folded(), data.catalog().sensitive, 0.5)
        df.collect()
        joined, todo = 0, [df._jdf.queryExecution().executedPlan()]
        while todo:
            node = todo.pop()
            todo += [node.children().apply(k) for k in range(node.children().size())]
            metrics = node.metrics()
            if "Join" in node.nodeName() and metrics.contains("numOutputRows"):
                joined += metrics.apply("numOutputRows").value()
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert joined < 10_000


def test_worked_mapping_loss(spark):
    data = src.example_31(spark)
    c = data.catalog()
    by = {v: k for k, v in c.names.items()}
    t = Hierarchy.from_paths({i: c.names[i] for i in c.public}, {by[i]: (up,) for i, up in (("beer", "alcohol"), ("wine", "alcohol"), ("fish", "meat"), ("beef", "meat"))})
    meat = t.parent[by["fish"]]
    m = suppress.Mapping("given", c, {by["s2"]}, {i: ("meat", t.loss(meat)) for i in t.leaves[meat]})
    assert loss.avg_loss(m.table(spark)).first()["avg_loss"] == pytest.approx(2 / 7)


@pytest.mark.parametrize("name", ["x_ex31_loss", "x_table1_covers", "x_table1_sars", "x_table1_support", "x_table1_trie"])
def test_worked_queries_read_given_tables(spark, monkeypatch, name):
    import duckdb

    from inferguard.plans import oracles, queries

    sf = "/root/testdata/sf0.001"
    monkeypatch.setattr(oracles, "brute", dict)
    db = duckdb.connect()
    for table in ("lineitem", "part"):
        db.execute(f"CREATE VIEW {table} AS SELECT * FROM '{sf}/{table}.parquet'")
    read, plain = [], src.load_table
    monkeypatch.setattr(src, "load_table", lambda s, d, table, *cols: read.append(table) or plain(s, d, table, *cols))
    got = sorted(tuple(r) for r in queries.REGISTRY[name](spark, sf).collect())
    assert {"lineitem", "part"} <= set(read)
    assert got == sorted(db.execute(oracles.oracle_sql()[name]).fetchall())


def long_world(seed, items=300, baskets=60, length=25):
    rng = random.Random(seed)
    return {b: " ".join(f"i{k:03d}" for k in rng.sample(range(items), length)) for b in range(baskets)}, " ".join(f"i{k:03d}" for k in range(0, items, 3))


def plain_violators(rows, sensitive, rho, size, strict=True):
    count = Counter()
    for items, w in rows:
        for k in (size, size + 1):
            for s in combinations(items, k):
                count[s] += w
    out = []
    for s, n in count.items():
        if len(s) == size + 1:
            tests = [(n * rho.denominator, count[tuple(i for i in s if i != a)] * rho.numerator) for a in s if a in sensitive]
            if broken := sum(x >= y if strict else x > y for x, y in tests):
                out.append((s, broken))
    return out


@pytest.mark.parametrize("step", [1, 500_000])
def test_rules_of_pairs_against_itemsets(monkeypatch, step):
    monkeypatch.setattr(pair_picks, "STEP", step)
    for seed in range(60):
        rng = random.Random(seed)
        universe = range(1, rng.randint(4, 30) + 1)
        rows = sorted({tuple(sorted(rng.sample(universe, rng.randint(1, min(len(universe), 9))))): rng.randint(1, 3) for _ in range(40)}.items())
        sensitive, rho, strict, refresh = set(rng.sample(universe, rng.randint(0, len(universe)))), Fraction(rng.choice(["0.3", "0.5", "1", "1.5"])), seed % 3 > 0, seed % 5 > 0
        picker = suppress.Picker({i: Fraction(rng.randint(1, 9), rng.randint(1, 3)) for i in universe}, frozenset(sensitive))
        start = [0]
        for items, _ in rows:
            start.append(start[-1] + len(items))
        places = pair_picks.Places(pair_picks.np.array([i for items, _ in rows for i in items]), pair_picks.np.array(start), pair_picks.np.array([w for _, w in rows]), sensitive)
        assert sorted(pair_picks.single_rules(places, rho, strict)) == sorted(plain_violators(rows, sensitive, rho, 1, strict))
        assert pair_picks.greedy(pair_picks.PairRules(places, rho, strict), picker, refresh) == picker.picks(plain_violators(rows, sensitive, rho, 2, strict), refresh)


def test_long_baskets_make_no_itemsets_of_three(spark, monkeypatch):
    rows, secret = long_world(1)
    data = src.literal(spark, rows, secret)
    with monkeypatch.context() as m:
        m.setattr(suppress, "pair_picks", lambda *a: None)
        want = suppress.greedy_suppress(data, 0.5).trace
    made = []
    monkeypatch.setattr(suppress, "band_violators", lambda *a, **k: made.append(a[3]) or rules.band_violators(*a, **k))
    assert suppress.greedy_suppress(data, 0.5).trace == want
    assert not {1, 2} & set(made)


@pytest.mark.parametrize("once", [0, 20])
def test_split_victims_against_itemsets(monkeypatch, once):
    monkeypatch.setattr(split_rules, "ONCE", once)
    for seed in range(60):
        rng = random.Random(seed)
        nodes, sensitive = list(range(101, 102 + rng.randint(0, 7))), set(range(1, 2 + rng.randint(0, 5)))
        heads, every = set(rng.sample(nodes, rng.randint(1, len(nodes)))), sorted(sensitive) + nodes
        rows = sorted({tuple(sorted(rng.sample(every, rng.randint(1, min(7, len(every)))))): rng.randint(1, 3) for _ in range(50)}.items())
        picker, rho, top = suppress.Picker({i: Fraction(rng.randint(1, 9 if i < 100 else 30)) for i in every}, frozenset(sensitive)), Fraction(rng.choice(["0.3", "0.5", "1"])), rng.choice([None, 2])
        want = []
        for k in range(1, (top or 6) + 1):
            want += picker.picks([(s, n) for s, n in plain_violators(rows, sensitive, rho, k) if heads & set(s) and not set(want) & set(s)])
        items, weights = [list(s) for s, _ in rows], [w for _, w in rows]
        assert split_rules.split_victims(items, weights, heads, sensitive, rho, picker, top) in (want, sorted(want))
        price = lambda victims: sum((picker.price[v] for v in victims), Fraction(0))
        enough = Fraction(rng.randint(1, 12))
        some = split_rules.split_victims(items, weights, heads, sensitive, rho, picker, top, enough)
        assert (price(some) >= enough) == (price(want) >= enough) and (price(want) >= enough or sorted(some) == sorted(want))


def test_splits_counted_by_part_change_nothing(spark, monkeypatch):
    rows, secret = long_world(2, items=60, baskets=30, length=7)
    data = src.literal(spark, rows, secret)
    tree = tree_of(data, 3)
    with monkeypatch.context() as m:
        m.setattr(specialize, "counted_by_part", lambda *a: {})
        want = specialize.topdown_specialize(data, tree, 0.5).trace
    levels = []
    monkeypatch.setattr(specialize, "band_violators", lambda *a, **k: levels.append(a[3]) or rules.band_violators(*a, **k))
    assert specialize.topdown_specialize(data, tree, 0.5).trace == want
    assert len(want) > 2 and not levels


def test_cheap_items_follow_or_stay_among_any_number_of_nodes(monkeypatch):
    nodes, sensitive, heads, rho = list(range(101, 171)), {1, 2, 3}, {101, 102, 103}, Fraction(1, 2)
    picker = suppress.Picker({i: Fraction(1 if i < 100 else 9) for i in [*sensitive, *nodes]}, frozenset(sensitive))
    for seed in range(20):
        rng = random.Random(seed)
        rows = sorted({tuple([rng.choice([1, 2, 3])] * (b % 4 == 0) + sorted({rng.choice([101, 102, 103]), *rng.sample(nodes, 4)})): 1 for b in range(60)})
        want = [s for s in sorted(sensitive) if any(s in t for k in range(1, 6) for t, _ in plain_violators([(r, 1) for r in rows], sensitive, rho, k) if heads & set(t))]
        assert split_rules.split_victims([list(r) for r in rows], [1] * len(rows), heads, sensitive, rho, picker) == want
