"""One query per method, measure, variant, workload and operator, on the given tables."""

from __future__ import annotations

from contextvars import ContextVar
from fractions import Fraction
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.itemsets import count_level, count_levels, ids, u01
from ..operators import inject, loss, mining, rules, specialize, suppress
from ..operators.hierarchy import Cut, Hierarchy
from ..sources import baskets as src
from ..streaming import frozen
from .workloads import GRIDS, all_items_tree, losses_only, run_point, run_workload, tree_of

REGISTRY: dict = {}


def query(f):
    REGISTRY[f.__name__] = f
    return f


def names_of(items: DataFrame, col: str):
    """Itemset ids -> names joined by '|', through the item list."""
    table = F.create_map(*[F.lit(x) for r in items.select("item_id", "item").collect() for x in (r["item_id"], r["item"])])
    return F.concat_ws("|", F.transform(col, lambda x: F.element_at(table, x))), table


#: Longest basket of the queries whose SQL keeps that many items at most; their ``_whole`` versions lift it.
LIMIT: ContextVar = ContextVar("longest basket", default={})


def e1(spark, sf_dir, **options):
    return src.dataset(spark, sf_dir, **(options | LIMIT.get()))


def whole(f):
    """The same query over baskets of every length."""

    def run(spark, sf_dir):
        token = LIMIT.set({"max_len": None})
        try:
            return f(spark, sf_dir)
        finally:
            LIMIT.reset(token)

    return run


def named_rules(data: src.Dataset, df: DataFrame) -> DataFrame:
    ant, table = names_of(data.items, "antecedent")
    return df.select(ant.alias("antecedent"), F.element_at(table, F.col("consequent")).alias("consequent"), "sup_both", "sup_ant", F.round(F.col("sup_both") / F.col("sup_ant"), 6).alias("conf"))


# Model


@query
def m_item_support(spark, sf_dir):
    return e1(spark, sf_dir).items.select("item", "support")


def _support_k(k):
    def run(spark, sf_dir):
        data = e1(spark, sf_dir)
        name, _ = names_of(data.items, "chosen")
        return count_level(data.baskets, k).select(name.alias("itemset"), F.col("n").alias("tx_support"))

    return run


def _sar_k(k, violating=False):
    def run(spark, sf_dir):
        data = e1(spark, sf_dir)
        df = rules.sensitive_rules(data.folded(), data.catalog().sensitive, k)
        return named_rules(data, df.where(rules.breaks(Fraction(1, 2))) if violating else df)

    return run


for _k in (2, 3):
    REGISTRY[f"m_support_k{_k}"] = _support_k(_k)
for _k in (1, 2, 3, 4):
    REGISTRY[f"m_sar_k{_k}"] = _sar_k(_k)
    REGISTRY[f"m_violations_k{_k}"] = _sar_k(_k, True)


@query
def m_profile(spark, sf_dir):
    data = e1(spark, sf_dir)
    return rules.sar_profile(data.folded(), data.catalog().sensitive, 0.5)


@query
def m_public_adversary(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    return named_rules(data, rules.violations(data.folded(), data.catalog().sensitive, 0.3, max_size=2, antecedent_domain="public"))


@query
def m_quick_reject(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    return named_rules(data, rules.quick_violation(data.folded(), data.catalog().sensitive, 0.5))


@query
def m_group_exposure(spark, sf_dir):
    data = e1(spark, sf_dir)
    sig, table = names_of(data.items, "signature")
    return rules.group_exposure(data.folded(), data.catalog().sensitive, 5).select(sig.alias("signature"), F.element_at(table, F.col("consequent")).alias("consequent"), "hits", "group_size", F.round("share", 6).alias("share"))


@query
def m_attack(spark, sf_dir):
    data = e1(spark, sf_dir)
    c = data.catalog()
    _, table = names_of(data.items, "items")
    return rules.attack(data.folded(), c.sensitive, [c.public[0]]).select(F.element_at(table, F.col("consequent")).alias("consequent"), "hits", F.round("conf", 6).alias("conf"))


@query
def m_cover_intersection(spark, sf_dir):
    data = e1(spark, sf_dir)
    pairs = data.items.select(F.col("item_id").alias("a")).join(data.items.select(F.col("item_id").alias("b")), F.col("a") < F.col("b")).select(F.array("a", "b").alias("itemset"))
    name, _ = names_of(data.items, "itemset")
    return rules.intersect_covers(rules.covers(data.baskets), pairs).where("tx_support > 0").select(name.alias("itemset"), "tx_support")


@query
def m_policy_merge(spark, sf_dir):
    """Each customer's own wish: the first brand of their baskets by name."""
    prefs = src.customer_items(spark, sf_dir).groupBy("basket").agg(F.min("item").alias("item")).select(F.col("basket").alias("user"), "item")
    return src.merge_preferences(prefs, src.load_table(spark, sf_dir, "part").select(F.col("p_brand").alias("item")))


# Losses, on the tree of the default encoding


def _tree(spark, sf_dir):
    data = e1(spark, sf_dir)
    t = tree_of(data)
    nodes, closure = t.nodes(spark), t.closure(spark)
    return data, t, nodes, closure, loss.node_loss(closure, nodes)


@query
def l_node_loss(spark, sf_dir):
    _, _, nodes, _, losses = _tree(spark, sf_dir)
    return losses.join(nodes.select("node", "name"), "node").select("name", "n_leaves", F.round("loss", 6).alias("loss"))


@query
def l_gil(spark, sf_dir):
    data, _, nodes, closure, losses = _tree(spark, sf_dir)
    return loss.generalization_loss(closure, data.items, losses).join(nodes.select("node", "name"), "node").select("name", "mass", F.round("gil", 6).alias("gil"), F.round("residual", 6).alias("residual"))


@query
def l_split_gain(spark, sf_dir):
    data, _, nodes, closure, losses = _tree(spark, sf_dir)
    gain = loss.split_gain(loss.generalization_loss(closure, data.items, losses), nodes)
    return gain.join(nodes.select("node", "name"), "node").select("name", F.round("gain", 6).alias("gain"))


@query
def l_payoff(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    v = suppress.violators_at(data.folded(), data.catalog().sensitive, Fraction(3, 10), 3)
    return loss.payoff(v, data.items).select("item", "n_rules", "support", F.round("payoff", 6).alias("payoff"))


@query
def l_hide_loss(spark, sf_dir):
    return loss.avg_loss(suppress.hide_all_sensitive(e1(spark, sf_dir)).table(spark)).select(F.round("avg_loss", 6).alias("avg_loss"))


@query
def l_suppressed_share(spark, sf_dir):
    data = e1(spark, sf_dir)
    return loss.suppressed_share(suppress.greedy_suppress(data).table(spark)).select("kind", F.round("share", 6).alias("share"))


@query
def l_inject_loss(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    noisy = inject.keep_and_inject(data.baskets, sorted(data.catalog().names), 0.5)
    return loss.inject_loss(noisy, all_items_tree(data)).select(F.round("avg_loss", 6).alias("avg_loss"))


# Methods


def _mapping(m: suppress.Mapping, spark: SparkSession) -> DataFrame:
    return m.table(spark).select("item", "reason", "support", F.round("loss", 6).alias("loss"))


@query
def s_greedy(spark, sf_dir):
    return _mapping(suppress.greedy_suppress(e1(spark, sf_dir)), spark)


@query
def s_greedy_static(spark, sf_dir):
    return _mapping(suppress.greedy_suppress(e1(spark, sf_dir), 0.3, refresh=False), spark)


@query
def s_greedy_bounded(spark, sf_dir):
    return _mapping(suppress.greedy_suppress(e1(spark, sf_dir), 0.3, max_size=2), spark)


@query
def s_greedy_sensitive_only(spark, sf_dir):
    return _mapping(suppress.greedy_suppress(e1(spark, sf_dir, max_len=None), 0.3, victims="sensitive"), spark)


@query
def s_exhaustive(spark, sf_dir):
    return _mapping(suppress.exhaustive_suppress(e1(spark, sf_dir, encoding="E2", max_len=None)), spark)


@query
def s_hide_all(spark, sf_dir):
    return _mapping(suppress.hide_all_sensitive(e1(spark, sf_dir)), spark)


@query
def s_residual(spark, sf_dir):
    """Rules at or above rho after greedy suppression: none."""
    data = e1(spark, sf_dir, max_len=None)
    m = suppress.greedy_suppress(data)
    return named_rules(data, rules.violations(src.fold(m.apply(data.baskets)), data.catalog().sensitive, 0.5))


@query
def s_partial_false_rules(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    c = data.catalog()
    item = c.public[0]
    partial = suppress.partial_suppress(data.baskets, item, F.pmod("basket_id", F.lit(2)) == 0)
    found = suppress.false_rules(data.baskets, partial, c.sensitive)
    ant, table = names_of(data.items, "antecedent")
    return found.select(ant.alias("antecedent"), F.element_at(table, F.col("consequent")).alias("consequent"), F.round("conf", 6).alias("conf"), F.round("true_conf", 6).alias("true_conf"))


@query
def t_specialize(spark, sf_dir):
    data = e1(spark, sf_dir)
    return _mapping(specialize.topdown_specialize(data, tree_of(data)), spark)


@query
def t_specialize_trace(spark, sf_dir):
    data = e1(spark, sf_dir)
    m = specialize.topdown_specialize(data, tree_of(data))
    return spark.createDataFrame([(t[0], float(t[2]), float(t[3]), float(t[4]), len(t[5])) for t in m.trace[1:]], "step int, gain double, loss double, net double, n_victims int").select("step", *[F.round(c, 6).alias(c) for c in ("gain", "loss", "net")], "n_victims")


@query
def t_specialize_residual(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    m = specialize.topdown_specialize(data, tree_of(data))
    bad = rules.violations(src.fold(m.apply(data.baskets)), data.catalog().sensitive - m.suppressed, 0.5)
    return bad.select(F.size("antecedent").alias("size"), "sup_both", "sup_ant")


@query
def t_generalize_only(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    return _mapping(specialize.topdown_specialize(data, tree_of(data), allow_suppression=False), spark)


@query
def t_fanout_tree(spark, sf_dir):
    _, _, nodes, _, _ = _tree(spark, sf_dir)
    return nodes.select("name", "is_leaf", "n_leaves", "lo", "hi")


@query
def t_attr_tree(spark, sf_dir):
    part = src.load_table(spark, sf_dir, "part", "p_type", "p_brand", "p_name").withColumn("item", F.concat_ws("/", "p_type", "p_brand"))
    items = part.select("item", "p_type").distinct()
    names = {i: r["item"] for i, r in enumerate(items.orderBy("item").collect(), 1)}
    t = Hierarchy.from_columns(items, names, ["p_type"])
    return t.nodes(spark).where("not is_leaf").select("name", "n_leaves")


@query
def t_apply_cut(spark, sf_dir):
    """Baskets with every public item at its first-level group; sensitive ones deleted."""
    data = e1(spark, sf_dir)
    t = tree_of(data)
    cut = Cut.initial(t).split(t.root)
    out = src.fold(suppress.apply_mapping(data.baskets, cut.published()))
    table = F.create_map(*[F.lit(x) for n in cut.nodes for x in (n, t.names[n])])
    return out.select(F.concat_ws("|", F.array_sort(F.transform("items", lambda x: F.element_at(table, x)))).alias("items"), "weight")


@query
def t_bounds(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    t, c = tree_of(data), data.catalog()
    node = t.children[t.root][0]
    _, table = names_of(data.items, "items")
    return specialize.confidence_bounds(data.folded(), t, node, min(c.sensitive)).select(F.element_at(table, F.col("leaf")).alias("leaf"), F.round("low", 6).alias("low"), F.round("high", 6).alias("high"))


# Randomization


@query
def r_keep(spark, sf_dir):
    data = e1(spark, sf_dir)
    name, _ = names_of(data.items, "kept")
    return inject.keep_binomial(data.baskets, 0.5).select("basket_id", name.alias("kept"))


@query
def r_keep_sized(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    return inject.keep_sized(data.baskets, [0.25, 0.25, 0.5]).groupBy(F.size("items").alias("n")).agg(F.sum(F.size("kept")).alias("kept"))


@query
def r_noisy(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=3)
    return inject.keep_and_inject(data.baskets, sorted(data.catalog().names), 0.5).select("basket_id", F.size("noisy").cast("long").alias("n_noisy"), F.size(F.array_except("items", "noisy")).cast("long").alias("n_lost"))


@query
def r_counted(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    noisy = inject.keep_and_inject(data.baskets, sorted(data.catalog().names), 0.2, how="counted")
    return noisy.agg(F.count("*").alias("n"), F.sum(F.size("noisy")).alias("n_noisy"))


# Utility


@query
def u_rules(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    ant, table = names_of(data.items, "antecedent")
    return mining.mine_rules(data.folded(), 200, 0.1).select(ant.alias("antecedent"), F.element_at(table, F.col("consequent")).alias("consequent"), "support", F.round("conf", 6).alias("conf"))


@query
def u_truthful(spark, sf_dir):
    """Published rules that the mapped originals deny: none."""
    data = e1(spark, sf_dir, max_len=None)
    t = tree_of(data)
    m = specialize.topdown_specialize(data, t)
    out = src.fold(m.apply(data.baskets))
    # A published node holds in an original basket if any of its leaves is there: by the tree's closure, not by the mapping.
    nodes = spark.createDataFrame([(n,) for n in sorted({m.target.get(i, i) for i in data.catalog().names if i not in m.suppressed})], "node int")
    closure = t.closure(spark).unionByName(spark.createDataFrame([(s, s) for s in sorted(data.catalog().sensitive)], "node int, leaf int"))
    held = data.baskets.select("basket_id", F.explode("items").alias("leaf")).join(F.broadcast(closure.join(nodes, "node", "left_semi")), "leaf")
    again = held.groupBy("basket_id").agg(F.array_sort(F.collect_set("node")).alias("items")).withColumn("weight", F.lit(1).cast("long"))
    bad = mining.untrue(mining.mine_rules(out, 50, 0.1), src.fold(again), 50)
    return bad.select(F.size("antecedent").alias("size"), "support")


@query
def u_preserved(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    return mining.preserved(data.folded(), src.fold(suppress.hide_all_sensitive(data).apply(data.baskets)), 200, 0.1)


# Parts of the methods by themselves, over baskets of every length


@query
def m_cover_levels(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    found, _ = names_of(data.items, "chosen")
    return rules.cover_levels(data.baskets, 3).select(found.alias("itemset"), F.col("n").alias("tx_support"))


@query
def l_capacity(spark, sf_dir):
    """Long baskets: what a customer ever bought."""
    return loss.capacity(e1(spark, sf_dir, encoding="E5", max_len=None).baskets).select("n_items", "n_baskets", F.round("share", 6).alias("share"), "subsets")


@query
def s_select_only(spark, sf_dir):
    """Items that suppression would pick, in order, with nothing deleted."""
    data = e1(spark, sf_dir, max_len=None)
    c, rho = data.catalog(), Fraction(3, 10)
    picker = suppress.Picker({i: Fraction(n) for i, n in c.support.items()}, c.sensitive)
    picks = suppress.greedy_victims(data.folded(), c.sensitive, rho, picker)
    return spark.createDataFrame([(k, c.names[i], c.support[i]) for k, (_, i) in enumerate(picks, 1)], "place int, item string, residual long")


@query
def s_violator_index(spark, sf_dir):
    """Each item's violating rules of at most three antecedent items at rho 0.3, and its transactions."""
    data = e1(spark, sf_dir, max_len=None)
    found = rules.band_violators(data.folded(), data.catalog().sensitive, Fraction(3, 10), 1, 3)
    return loss.payoff(found, data.items).where("n_rules > 0").select("item", "n_rules", "support")


def _first_cut(spark, sf_dir):
    """Baskets of every length, the sensitive items left after rules among them are cleared, and the cut below the root."""
    data = e1(spark, sf_dir, max_len=None)
    c, t = data.catalog(), tree_of(data)
    picker = suppress.Picker({i: Fraction(n) for i, n in c.support.items()}, c.sensitive)
    alone = src.fold(data.folded().withColumn("items", F.array_intersect("items", ids(c.sensitive))))
    live = set(c.sensitive) - {i for _, i in suppress.greedy_victims(alone, c.sensitive, Fraction(1, 2), picker)}
    return data, t, live, Cut.initial(t).split(t.root)


@query
def t_candidates_round1(spark, sf_dir):
    """Every split of the cut below the root: gain, loss of what must go, and their difference."""
    data, t, live, cut = _first_cut(spark, sf_dir)
    found = specialize.evaluate_splits(data.folded(), live, t, cut, cut.candidates(), data.catalog().support, Fraction(1, 2))
    rows = [(t.names[e.node], round(float(e.gain), 6), round(float(e.loss), 6), round(float(e.net), 6), len(e.victims)) for e in found]
    return spark.createDataFrame(rows, "name string, gain double, loss double, net double, n_victims int")


@query
def l_payoff_node(spark, sf_dir):
    """Payoff of the nodes below the root, over violating rules of at most two antecedent items at rho 0.3."""
    data, t, live, cut = _first_cut(spark, sf_dir)
    support = data.catalog().support
    out = src.fold(suppress.apply_mapping(data.folded(), cut.published() | {s: s for s in live}))
    found = rules.band_violators(out, live, Fraction(3, 10), 1, 2)
    left = spark.createDataFrame([(n, t.names[n], float(t.residual(n, support))) for n in sorted(cut.nodes)], "node int, name string, residual double")
    return loss.payoff_node(found, left).select("name", "n_rules", F.round("residual", 6).alias("residual"), F.round("payoff", 6).alias("payoff"))


# Workloads: a query for every grid point, and the points of the SQL of w_length, w_rho, w_fanout and w_share together


def _workload(name, points, **options):
    return lambda spark, sf_dir: losses_only(run_workload(name, spark, sf_dir, points, budget=None, **options))


REGISTRY |= {
    "w_dataset_e3": _workload("w_dataset", ["E3"]),
    "w_dataset_e7": _workload("w_dataset", ["E7"]),
    "w_length": _workload("w_length", [2, 3]),
    "w_rho": _workload("w_rho", [0.3, 0.7]),
    "w_fanout": _workload("w_fanout", [2, 8]),
    "w_share": _workload("w_share", [0.2, 0.6]),
    "w_domain": _workload("w_domain", [16]),
    "w_inject": _workload("w_inject_size", [3]),
}


for _grid, _points in GRIDS.items():
    for _, _value, _ in _points:
        REGISTRY[f"{_grid.replace('_size', '')}_{str(_value).lower().replace('.', '_')}"] = _workload(_grid, [_value])


@query
def w_lenfilter(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    n = F.size("items")
    return data.baskets.agg(F.count("*").alias("n"), F.count_if(n <= 5).alias("n_kept"), F.max(n).alias("longest"))


@query
def w_prefix(spark, sf_dir):
    data = e1(spark, sf_dir, max_len=None)
    return src.prefix(data.baskets, 1_000).select("basket_id", F.size("items").alias("n"))


# Relational operators and functions


@query
def op_pairs_theta(spark, sf_dir):
    pairs = src.order_items(spark, sf_dir).distinct()
    a, b = pairs.alias("a"), pairs.alias("b")
    return a.join(b, (F.col("a.basket") == F.col("b.basket")) & (F.col("a.item") < F.col("b.item"))).groupBy(F.col("a.item").alias("first"), F.col("b.item").alias("second")).agg(F.count("*").alias("n"))


@query
def op_subtree_range(spark, sf_dir):
    _, _, nodes, _, _ = _tree(spark, sf_dir)
    inner, leaf = nodes.where("not is_leaf").alias("n"), nodes.where("is_leaf").alias("l")
    return inner.join(leaf, (F.col("l.lo") >= F.col("n.lo")) & (F.col("l.lo") <= F.col("n.hi"))).groupBy(F.col("n.name").alias("name")).agg(F.count("*").alias("n"))


@query
def op_rollup_support(spark, sf_dir):
    lines = src.load_table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey")
    part = src.load_table(spark, sf_dir, "part", "p_partkey", "p_type", "p_brand")
    return lines.join(part, lines.l_partkey == part.p_partkey).rollup("p_type", "p_brand").agg(F.countDistinct("l_orderkey").alias("tx_support"))


@query
def op_cube_status(spark, sf_dir):
    m = suppress.hide_all_sensitive(e1(spark, sf_dir)).table(spark)
    return m.cube("is_sensitive", "reason").agg(F.count("*").alias("n"), F.sum("support").alias("support"))


@query
def op_anti_suppress(spark, sf_dir):
    data = e1(spark, sf_dir)
    rows = data.baskets.select("basket_id", F.explode("items").alias("item_id"))
    return rows.join(F.broadcast(data.items.where("is_sensitive")), "item_id", "left_anti").groupBy("basket_id").agg(F.count("*").alias("n"))


@query
def op_payoff_rank(spark, sf_dir):
    items = e1(spark, sf_dir).items
    return items.select("item", F.rank().over(W.orderBy(F.desc("support"))).alias("place"), F.ntile(4).over(W.orderBy(F.desc("support"), "item")).alias("quarter"))


@query
def op_running_loss(spark, sf_dir):
    items = e1(spark, sf_dir).items
    w = W.orderBy("support", "item").rowsBetween(W.unboundedPreceding, 0)
    return items.select("item", F.sum("support").over(w).alias("running"))


@query
def op_policy_asof(spark, sf_dir):
    """The latest earlier purchase event of the same user at each error event, without a range join."""
    ev = src.load_table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type")
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return ev.select("event_id", "event_type", last.alias("last_purchase")).where("event_type = 'error'").select("event_id", "last_purchase")


def _brands_by(spark, sf_dir, kind):
    part = src.load_table(spark, sf_dir, "part", "p_type", "p_brand")
    return part.where(F.col("p_type") == kind).select(F.col("p_brand").alias("item"))


@query
def op_set_union(spark, sf_dir):
    return _brands_by(spark, sf_dir, "PROMO").union(_brands_by(spark, sf_dir, "SMALL")).distinct()


@query
def op_set_intersect(spark, sf_dir):
    return _brands_by(spark, sf_dir, "PROMO").intersect(_brands_by(spark, sf_dir, "SMALL"))


@query
def op_set_except(spark, sf_dir):
    """Sales of each item beyond one, if an order with a key under 40 has it: a difference of bags."""
    pairs = src.order_items(spark, sf_dir, "p_name")
    return pairs.select("item").exceptAll(pairs.where("basket < 40").select("item").distinct()).groupBy("item").agg(F.count("*").alias("n"))


@query
def op_semi_node(spark, sf_dir):
    """Baskets under the first group of the tree."""
    data = e1(spark, sf_dir)
    t = tree_of(data)
    under = t.closure(spark).where(F.col("node") == t.children[t.root][0]).select(F.col("leaf").alias("item_id"))
    rows = data.baskets.select("basket_id", F.explode("items").alias("item_id"))
    return rows.join(F.broadcast(under), "item_id", "left_semi").select("basket_id").distinct()


@query
def op_loss_outer(spark, sf_dir):
    """Every item with the number of baskets of five that hold it, none included."""
    data = e1(spark, sf_dir, max_len=None)
    full = data.baskets.where(F.size("items") == 12).select(F.explode("items").alias("item_id")).groupBy("item_id").agg(F.count("*").alias("n"))
    return data.items.join(full, "item_id", "left").select("item", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


@query
def op_grouping_sets(spark, sf_dir):
    src.load_table(spark, sf_dir, "part", "p_type", "p_brand", "p_size").createOrReplaceTempView("grouped_part")
    return spark.sql("SELECT p_type, p_brand, count(*) AS n, max(p_size) AS largest FROM grouped_part GROUP BY GROUPING SETS ((p_type), (p_brand), ())")


@query
def op_contains(spark, sf_dir):
    """Baskets that hold both of the first two items."""
    data = e1(spark, sf_dir, max_len=None)
    return data.baskets.where(F.forall(ids([1, 2]), lambda x: F.array_contains("items", x))).select("basket_id", F.size("items").alias("n"))


@query
def op_top_rules(spark, sf_dir):
    """The twenty rules of one antecedent item with the most baskets behind them."""
    data = e1(spark, sf_dir, max_len=None)
    return named_rules(data, rules.sensitive_rules(data.folded(), data.catalog().sensitive, 1)).orderBy(F.desc("sup_both"), "antecedent", "consequent").limit(20).select("antecedent", "consequent", "sup_both")


def _written(spark, df, fmt):
    """``df`` as files of a format, in a folder of the warehouse that every executor reaches."""
    path = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/inferguard-{fmt}-{uuid4().hex}"
    writer = df.write.option("header", True) if fmt == "csv" else df.write
    writer.format(fmt).save(path)
    return path


@query
def src_text(spark, sf_dir):
    """Transactions written one to a line and read again: supports."""
    lines = src.order_items(spark, sf_dir).groupBy("basket").agg(F.concat_ws(",", F.collect_set("item")).alias("value")).select("value")
    return src.read_transactions_text(spark, _written(spark, lines, "text"), ",").groupBy("item").agg(F.count("*").alias("n"))


def _pairs(fmt):
    def run(spark, sf_dir):
        rows = src.order_items(spark, sf_dir).distinct().select(F.col("basket").cast("string").alias("basket"), "item")
        return src.read_pairs(spark, _written(spark, rows, fmt), fmt).groupBy("item").agg(F.countDistinct("basket").alias("n"))

    return run


REGISTRY |= {f"src_pairs_{fmt}": _pairs(fmt) for fmt in ("csv", "json", "orc", "parquet")}


@query
def src_decode(spark, sf_dir):
    """Baskets with their items' names again."""
    data = e1(spark, sf_dir, max_len=None)
    return src.decode(data.baskets, data.items).select("basket_id", F.concat_ws("|", "items").alias("items"))


@query
def fn_arrays(spark, sf_dir):
    b = e1(spark, sf_dir).baskets
    return b.select("basket_id", F.size(F.array_union("items", ids([1, 2]))).alias("n_union"), F.size(F.array_intersect("items", ids([1, 2, 3]))).alias("n_both"), F.aggregate("items", F.lit(0), lambda a, x: a + x).alias("total"), F.exists("items", lambda x: x > 20).alias("any_high"), F.forall("items", lambda x: x < 20).alias("all_low"))


@query
def fn_uniform(spark, sf_dir):
    return src.load_table(spark, sf_dir, "orders", "o_orderkey").select("o_orderkey", F.round(u01(F.lit("x"), F.col("o_orderkey")), 9).alias("u"))


@query
def fn_json(spark, sf_dir):
    return src.load_table(spark, sf_dir, "events", "props").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query
def src_sessions(spark, sf_dir):
    return e1(spark, sf_dir, encoding="E7b").baskets.groupBy(F.size("items").alias("n_items")).agg(F.count("*").alias("n"))


@query
def src_records(spark, sf_dir):
    return e1(spark, sf_dir, encoding="E10").items.select("item", "is_sensitive", "support")


@query
def src_document_words(spark, sf_dir):
    return src.dataset(spark, sf_dir, "E8", max_len=None).items.select("item", "support")


# Worked data


def _types(spark, sf_dir):
    """Order baskets of every length over part types: few items, as in the worked data."""
    return e1(spark, sf_dir, encoding="E2", max_len=None)


@query
def x_table1_support(spark, sf_dir):
    return _types(spark, sf_dir).items.select("item", "support")


@query
def x_table1_sars(spark, sf_dir):
    t = _types(spark, sf_dir)
    return rules.sar_profile(t.folded(), t.catalog().sensitive, 0.5)


@query
def x_table1_trie(spark, sf_dir):
    """Nodes of the set-enumeration tree over baskets of part types, by depth."""
    t = _types(spark, sf_dir)
    level = count_levels(t.folded(), 1, len(t.catalog().names))
    return level.groupBy(F.size("chosen").alias("depth")).agg(F.count("*").alias("n_nodes"), F.sum("n").alias("support"))


@query
def x_table1_covers(spark, sf_dir):
    t = _types(spark, sf_dir)
    found, _ = names_of(t.items, "chosen")
    return rules.cover_levels(t.baskets, 2).select(found.alias("itemset"), F.col("n").alias("tx_support"))


@query
def x_table1_suppress(spark, sf_dir):
    t = src.table_1(spark)
    rows = [(r, float(suppress.greedy_suppress(t, r).avg_loss()), float(specialize.topdown_specialize(t, tree_of(t, 2), r).avg_loss()), float(suppress.exhaustive_suppress(t, r).avg_loss())) for r in ("0.5", "0.7")]
    return spark.createDataFrame(rows, "rho string, suppress double, specialize double, optimum double")


@query
def x_ex31_loss(spark, sf_dir):
    """Loss of a given mapping: the last sensitive part type deleted, the first half of the public ones published as one."""
    c = _types(spark, sf_dir).catalog()
    half = c.public[: len(c.public) // 2]
    t = Hierarchy.from_paths({i: c.names[i] for i in c.public}, {i: ("low" if i in half else "high",) for i in c.public})
    low = t.parent[half[0]]
    m = suppress.Mapping("given", c, {max(c.sensitive)}, {i: ("low", t.loss(low)) for i in t.leaves[low]})
    return loss.avg_loss(m.table(spark)).select(F.round("avg_loss", 9).alias("avg_loss"))


# Streaming


def _event_stream(spark, sf_dir):
    schema = src.load_table(spark, sf_dir, "events").schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def _shared(spark, name):
    """A new folder that driver and executors share."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{folder.rstrip('/')}/{name}-{uuid4().hex}"


@query
def st_window_support(spark, sf_dir):
    df = frozen.stream_items(_event_stream(spark, sf_dir), "1 day")
    out = frozen.run_available(df, _shared(spark, "st_window_support"))
    return frozen.basket_sizes(out).groupBy("n_items").agg(F.count("*").alias("n"))


@query
def st_running_support(spark, sf_dir):
    rows = _event_stream(spark, sf_dir).select(F.array(F.get_json_object("props", "$.k").cast("int")).alias("items"), F.lit(1).alias("weight"))
    return frozen.run_available(frozen.running_support(rows), _shared(spark, "st_running_support"), "complete").select("item_id", "support")


@query
def st_sliding_support(spark, sf_dir):
    df = frozen.stream_items(_event_stream(spark, sf_dir), "2 days", slide="1 day")
    out = frozen.run_available(df, _shared(spark, "st_sliding_support"))
    return frozen.basket_sizes(out).groupBy("n_items").agg(F.count("*").alias("n"))


@query
def st_session_support(spark, sf_dir):
    df = frozen.stream_baskets(_event_stream(spark, sf_dir), "1 day", gap="6 hours", watermark="3650 days")
    out = frozen.run_available(df, _shared(spark, "st_session_support"), "complete")
    return out.groupBy(F.size("items").alias("n_items")).agg(F.count("*").alias("n"))


@query
def st_frozen(spark, sf_dir):
    """Event baskets, as a stream, under the mapping that hides every sensitive event type."""
    data = src.dataset(spark, sf_dir, "E7b", max_len=None)
    m = suppress.hide_all_sensitive(data)
    number = {v: k for k, v in data.catalog().names.items()}
    table = F.create_map(*[F.lit(x) for name, i in number.items() for x in (name, i)])
    rows = _event_stream(spark, sf_dir).select(F.col("event_id").alias("basket_id"), F.array(F.element_at(table, F.col("event_type"))).alias("items"), F.lit(1).cast("long").alias("weight"))
    out = frozen.run_available(frozen.apply_frozen(rows, m), _shared(spark, "st_frozen"))
    return out.groupBy(F.size("items").alias("n_items")).agg(F.count("*").alias("n"))


def _day_baskets(spark, sf_dir):
    """User-days of event types, with their sensitive type, and the days as a stream would bring them."""
    data = src.dataset(spark, sf_dir, "E7b", max_len=None)
    return data, data.catalog().sensitive, src.fold(data.baskets)


@query
def st_drift(spark, sf_dir):
    """Rules at or above 0.4 that the monitor finds once it has seen every event of the stream."""
    data, sensitive, _ = _day_baskets(spark, sf_dir)
    number = {v: k for k, v in data.catalog().names.items()}
    table = F.create_map(*[F.lit(x) for name, i in number.items() for x in (name, i)])
    monitor = frozen.DriftMonitor(_shared(spark, "drift"), sensitive, "0.4")
    batches = _event_stream(spark, sf_dir).select(F.concat_ws(":", F.col("user_id").cast("string"), F.to_date("ts").cast("string")).alias("basket_id"), F.element_at(table, F.col("event_type")).alias("item"))
    days = lambda batch: batch.groupBy("basket_id").agg(F.array_sort(F.collect_set("item")).alias("items")).withColumn("weight", F.lit(1).cast("long"))
    run = batches.writeStream.foreachBatch(lambda batch, epoch: monitor(days(batch), epoch)).trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.createDataFrame([(monitor.n_rules,)], "n_rules long")


@query
def st_release(spark, sf_dir):
    """A safe quarantine joins what is published: baskets without the sensitive type."""
    data, sensitive, days = _day_baskets(spark, sf_dir)
    hidden = src.fold(suppress.hide_all_sensitive(data).apply(data.baskets))
    out = frozen.release(hidden.where(F.size("items") > 2), hidden.where(F.size("items") <= 2), sensitive, "0.3")
    return out.groupBy(F.size("items").alias("n_items")).agg(F.sum("weight").alias("n"))


# Baskets of every length, where the query's own SQL stops at five items (r_noisy: three)

SHORT = (
    "m_item_support", "m_support_k2", "m_support_k3", "m_sar_k1", "m_sar_k2", "m_sar_k3", "m_sar_k4", "m_violations_k1", "m_violations_k2", "m_violations_k3", "m_violations_k4", "m_profile", "m_group_exposure",
    "m_attack", "m_cover_intersection", "l_node_loss", "l_gil", "l_split_gain", "l_hide_loss", "l_suppressed_share", "s_greedy", "s_greedy_static", "s_greedy_bounded", "s_hide_all",
    "t_specialize", "t_specialize_trace", "t_fanout_tree", "t_apply_cut", "r_keep", "r_noisy", "op_subtree_range", "op_cube_status", "op_anti_suppress", "op_payoff_rank", "op_running_loss",
    "fn_arrays", "src_sessions", "src_records",
)
REGISTRY |= {f"{name}_whole": whole(REGISTRY[name]) for name in SHORT}
