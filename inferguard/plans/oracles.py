"""DuckDB SQL for the queries; iterative methods are computed by brute force and given as VALUES."""

from __future__ import annotations

import os
from collections import Counter
from fractions import Fraction
from functools import lru_cache

from . import bruteforce as bf

#: Tables that the brute-force oracles read: those of the correctness run.
ORACLE_DIR = os.environ.get("INFERGUARD_ORACLE_DIR", "/root/testdata/sf0.01")


#: Longer than any basket.
ANY = 1_000_000


def base(item: str = "p_brand", max_len: int = 5, share: float = 0.4, pairs: str | None = None) -> str:
    """CTEs: bi (b, i), it (i, sup, secret, id), tree nodes at fan-out four are built where needed."""
    pairs = pairs or f"SELECT DISTINCT l_orderkey AS b, CAST({item} AS VARCHAR) AS i FROM lineitem JOIN part ON l_partkey = p_partkey"
    return f"""WITH pairs AS ({pairs}),
 sizes AS (SELECT b, count(*) AS n FROM pairs GROUP BY b),
 bi AS (SELECT pairs.b, pairs.i FROM pairs JOIN sizes ON pairs.b = sizes.b WHERE sizes.n <= {max_len}),
 names AS (SELECT DISTINCT i FROM pairs),
 marked AS (SELECT i, row_number() OVER (ORDER BY i) AS id, row_number() OVER (ORDER BY md5('s42:' || i)) <= floor({share} * (SELECT count(*) FROM names) + 0.5) AS secret FROM names),
 it AS (SELECT m.i, m.id, m.secret, CAST(count(bi.b) AS BIGINT) AS sup FROM marked m LEFT JOIN bi ON bi.i = m.i GROUP BY m.i, m.id, m.secret)"""


def level(k: int) -> str:
    """Subquery of all k-itemsets of bi: s1..sk and n."""
    cols = ", ".join(f"t{j}.i AS s{j}" for j in range(1, k + 1))
    joins = " ".join(f"JOIN bi t{j} ON t{j}.b = t1.b AND t{j}.i > t{j - 1}.i" for j in range(2, k + 1))
    return f"(SELECT {cols}, count(*) AS n FROM bi t1 {joins} GROUP BY {', '.join(f't{j}.i' for j in range(1, k + 1))})"


def joined(names: list[str]) -> str:
    return " || '|' || ".join(names)


def sars(k: int, where: str = "true", max_len: int = 5, item: str = "p_brand") -> str:
    """Rules with k antecedent items: each union's sensitive members in turn."""
    parts = []
    for j in range(1, k + 2):
        rest = [f"u.s{m}" for m in range(1, k + 2) if m != j]
        on = " AND ".join(f"a.s{m} = {r}" for m, r in enumerate(rest, 1))
        parts.append(f"SELECT {joined(rest)} AS antecedent, u.s{j} AS consequent, CAST(u.n AS BIGINT) AS sup_both, CAST(a.n AS BIGINT) AS sup_ant FROM un u JOIN it ON it.i = u.s{j} AND it.secret JOIN an a ON {on}")
    return f"{base(item, max_len)}, un AS {level(k + 1)}, an AS {level(k)}, r AS ({' UNION ALL '.join(parts)}) SELECT antecedent, consequent, sup_both, sup_ant, round(CAST(sup_both AS DOUBLE) / sup_ant, 6) AS conf FROM r WHERE {where}"


TREE = """, pub AS (SELECT i, sup, row_number() OVER (ORDER BY i) - 1 AS k, count(*) OVER () AS np FROM it WHERE NOT secret),
 nd AS (SELECT i AS name, i AS leaf, sup, np, k, true AS is_leaf FROM pub
   UNION ALL SELECT 'L1.' || CAST(k // 4 AS VARCHAR), i, sup, np, k, false FROM pub
   UNION ALL SELECT 'ALL', i, sup, np, k, false FROM pub),
 na AS (SELECT name, is_leaf, count(*) AS n_leaves, CAST(sum(sup) AS BIGINT) AS mass, max(np) AS np, min(k) + 1 AS lo, max(k) + 1 AS hi,
   CASE WHEN is_leaf THEN 0.0 ELSE CAST(count(*) AS DOUBLE) / max(np) END AS loss FROM nd GROUP BY name, is_leaf)"""


def text(x) -> str:
    return "NULL" if x is None else "'" + x.replace("'", "''") + "'" if isinstance(x, str) else repr(x)


def values(cols: dict[str, str], rows: list[tuple]) -> str:
    """A SELECT of literal rows with types."""
    names = list(cols)
    casts = ", ".join(f"CAST({n} AS {t}) AS {n}" for n, t in cols.items())
    if not rows:
        return f"SELECT {', '.join(f'CAST(NULL AS {t}) AS {n}' for n, t in cols.items())} WHERE false"
    return f"SELECT {casts} FROM (VALUES {', '.join('(' + ', '.join(map(text, r)) + ')' for r in rows)}) v({', '.join(names)})"


@lru_cache
def world(column: str = "p_brand", max_len: int = 5, share: float = 0.4, fanout: int = 4) -> bf.World:
    return bf.brand_world(ORACLE_DIR, column, max_len, share=share, fanout=fanout)


def mapping_rows(w: bf.World, lost: dict) -> str:
    rows = [(i, "suppressed" if lost.get(i) == 1 else "generalized" if lost.get(i, 0) > 0 else "kept", w.sup[i], round(float(lost.get(i, 0)), 6)) for i in w.items]
    return values({"item": "VARCHAR", "reason": "VARCHAR", "support": "BIGINT", "loss": "DOUBLE"}, rows)


@lru_cache
def losses(w: bf.World, rho: Fraction, method: str) -> dict:
    return {i: Fraction(1) for i in w.secret} if method == "hide" else bf.suppress(w, rho) if method == "suppress" else bf.specialize(w, rho)[0]


def point(w: bf.World, value: str, rho: Fraction, methods=("hide", "suppress", "specialize")) -> list[tuple]:
    out = []
    for m in methods:
        lost = losses(w, rho, m)
        gone = {i for i, x in lost.items() if x == 1}
        out.append((value, m, len(w.baskets), round(float(w.average(lost)), 6), len(gone & w.secret), len(gone - w.secret)))
    return out


POINT = {"value": "VARCHAR", "method": "VARCHAR", "n_baskets": "BIGINT", "avg_loss": "DOUBLE", "n_sensitive_suppressed": "INTEGER", "n_public_suppressed": "INTEGER"}


def brute() -> dict[str, str]:
    """Oracles that need the tables at hand; left out where they are not there."""
    if not os.path.exists(f"{ORACLE_DIR}/lineitem.parquet"):
        return {}
    w, half, r3 = world(), Fraction(1, 2), Fraction(3, 10)
    lost, _, trace = bf.specialize(w, half)
    greedy = bf.suppress(w, half)
    gone = set(greedy)
    share = [("sensitive", len(gone & w.secret) / len(w.secret)), ("public", len(gone - w.secret) / len(w.public))]
    return {
        "s_greedy": mapping_rows(w, greedy),
        "s_greedy_static": mapping_rows(w, bf.suppress(w, r3, refresh=False)),
        "s_greedy_bounded": mapping_rows(w, bf.suppress(w, r3, limit=2)),
        "l_suppressed_share": values({"kind": "VARCHAR", "share": "DOUBLE"}, [(k, round(x, 6)) for k, x in share]),
        "t_specialize": mapping_rows(w, lost),
        "t_specialize_trace": values({"step": "INTEGER", "gain": "DOUBLE", "loss": "DOUBLE", "net": "DOUBLE", "n_victims": "INTEGER"}, [(k, round(float(t[1]), 6), round(float(_cost(w, t)), 6), round(float(t[1] - _cost(w, t)), 6), len(t[3])) for k, t in enumerate(trace, 1)]),
        "w_length": values(POINT, [r for k in (2, 3) for r in point(world(max_len=k), str(k), half)]),
        "w_rho": values(POINT, [r for x in ("0.3", "0.7") for r in point(w, x, Fraction(x))]),
        "w_fanout": values(POINT, [r for f in (2, 8) for r in point(world(fanout=f), str(f), half, ("specialize",))]),
        "w_share": values(POINT, [r for s in (0.2, 0.6) for r in point(world(share=s), str(s), half)]),
        "w_dataset_e3": values(POINT, point(world("p_name"), "E3", half)),
        **grid_points(w, half),
        **parts(),
        **injection(),
    }


def parts() -> dict[str, str]:
    """Parts of the methods by plain loops over baskets of every length."""
    w, half, r3 = world(max_len=ANY), Fraction(1, 2), Fraction(3, 10)
    tree_name = lambda n: f"L1.{w.public.index(min(w.under[n])) // 4}"
    index = bf.rules_by_member(Counter(w.baskets), w.secret, r3, (1, 2, 3))
    live, cut = bf.below_root(w, half)
    hits = bf.rules_by_member(bf.seen_through(w, live, cut), live, r3, (1, 2))
    left = {n: float(w.mass(n) * (1 - w.loss(n))) for n in cut}
    picks = bf.clear(Counter(w.baskets), w.secret, r3, w.sup, w.rank)
    return {
        "s_select_only": values({"place": "INTEGER", "item": "VARCHAR", "residual": "BIGINT"}, [(k, i, w.sup[i]) for k, i in enumerate(picks, 1)]),
        "s_violator_index": values({"item": "VARCHAR", "n_rules": "BIGINT", "support": "BIGINT"}, [(i, n, w.sup[i]) for i, n in index.items()]),
        "t_candidates_round1": values({"name": "VARCHAR", "gain": "DOUBLE", "loss": "DOUBLE", "net": "DOUBLE", "n_victims": "INTEGER"}, [(tree_name(x), round(float(g), 6), round(float(c), 6), round(float(g - c), 6), v) for x, g, c, v in bf.split_looks(w, half)]),
        "l_payoff_node": values({"name": "VARCHAR", "n_rules": "BIGINT", "residual": "DOUBLE", "payoff": "DOUBLE"}, [(tree_name(n), hits[n], round(left[n], 6), round(hits[n] / left[n], 6)) for n in cut]),
    }


def grid_points(w: bf.World, half: Fraction) -> dict[str, str]:
    """One oracle for each grid point whose brute force is quick."""
    out = {"w_dataset_e1": values(POINT, point(w, "E1", half))}
    for k in (2, 3, 5):
        out[f"w_length_{k}"] = values(POINT, point(world(max_len=k), str(k), half))
    for x in ("0.3", "0.5", "0.7", "0.9"):
        out[f"w_rho_{x.replace('.', '_')}"] = values(POINT, point(w, x, Fraction(x)))
    for k in (16, 32):
        out[f"w_domain_{k}"] = values(POINT, point(bf.restricted_world(ORACLE_DIR, "p_name", k), str(k), half))
    out["w_domain"] = out["w_domain_16"]
    for f in (2, 4, 6, 8, 10):
        out[f"w_fanout_{f}"] = values(POINT, point(world(fanout=f), str(f), half, ("specialize",)))
    for s in (0.1, 0.2, 0.3, 0.4, 0.5, 0.6):
        out[f"w_share_{str(s).replace('.', '_')}"] = values(POINT, point(world(share=s), str(s), half))
    return out


def injection() -> dict[str, str]:
    """Keep-and-inject by plain loops, alone and beside specialization."""
    orders = bf.order_baskets(ORACLE_DIR)
    every = bf.World(orders.values())
    n, items = bf.counted_sizes(every, orders, 0.2)
    out = {
        "l_inject_loss": values({"avg_loss": "DOUBLE"}, [(round(float(bf.inject_average(every, orders, 0.5)), 6),)]),
        "r_counted": values({"n": "BIGINT", "n_noisy": "BIGINT"}, [(n, items)]),
    }

    def both(value: str, k: int, rho: Fraction) -> str:
        short, w = {o: b for o, b in orders.items() if len(b) <= k}, world(max_len=k)
        lost = round(float(bf.inject_average(w, short, float(1 - rho))), 6)
        return values(POINT, [*point(w, value, rho, ("specialize",)), (value, "inject", len(short), lost, 0, 0)])

    out |= {f"w_inject_{k}": both(str(k), k, Fraction(1, 2)) for k in (2, 3, 5)} | {"w_inject": both("3", 3, Fraction(1, 2))}
    return out | {f"w_inject_rho_{x.replace('.', '_')}": both(x, 5, Fraction(x)) for x in ("0.3", "0.5", "0.7")}


def _cost(w: bf.World, step) -> Fraction:
    """Residual loss of a step's victims."""
    return sum((Fraction(w.sup[v]) if v in w.secret else w.mass(v) * (1 - w.loss(v)) for v in step[3]), Fraction(0))


def oracle_sql() -> dict[str, str]:
    k2 = f"{base()}, un AS {level(2)} SELECT s1 || '|' || s2 AS itemset, CAST(n AS BIGINT) AS tx_support FROM un"
    out = {
        "m_item_support": f"{base()} SELECT i AS item, sup AS support FROM it",
        "m_support_k2": k2,
        "m_cover_intersection": k2,
        "m_cover_levels": f"{base(max_len=ANY)}, un AS {level(3)} SELECT s1 || '|' || s2 || '|' || s3 AS itemset, CAST(n AS BIGINT) AS tx_support FROM un",
        "l_capacity": "WITH p AS (SELECT o_custkey, count(DISTINCT p_brand) AS n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey), c AS (SELECT n, count(*) AS k FROM p GROUP BY n) SELECT CAST(n AS INTEGER) AS n_items, k AS n_baskets, round(CAST(sum(k) OVER (ORDER BY n) AS DOUBLE) / sum(k) OVER (), 6) AS share, sum(k * (power(2.0, n) - 1)) OVER (ORDER BY n) AS subsets FROM c",
        "st_release": "WITH p AS (SELECT user_id, CAST(ts AS DATE) AS d, count(DISTINCT event_type) AS n FROM events WHERE event_type <> 'error' GROUP BY 1, 2) SELECT CAST(n AS INTEGER) AS n_items, count(*) AS n FROM p GROUP BY 1",
        "st_drift": "WITH t AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS k FROM (SELECT DISTINCT event_type FROM events WHERE event_type <> 'error')), p AS (SELECT user_id, CAST(ts AS DATE) AS d, bit_or(CASE WHEN t.k IS NULL THEN 0 ELSE CAST(power(2, t.k) AS BIGINT) END) AS m, bool_or(e.event_type = 'error') AS bad FROM events e LEFT JOIN t ON t.event_type = e.event_type GROUP BY 1, 2), a AS (SELECT unnest(range(1, (SELECT CAST(power(2, count(*)) AS BIGINT) FROM t))) AS a), s AS (SELECT a, count(*) AS n, count(*) FILTER (WHERE bad) AS k FROM a JOIN p ON (p.m & a.a) = a.a GROUP BY a) SELECT count(*) AS n_rules FROM s WHERE k > 0 AND 10 * k >= 4 * n",
        "m_support_k3": f"{base()}, un AS {level(3)} SELECT s1 || '|' || s2 || '|' || s3 AS itemset, CAST(n AS BIGINT) AS tx_support FROM un",
        **{f"m_sar_k{k}": sars(k) for k in (1, 2, 3, 4)},
        **{f"m_violations_k{k}": sars(k, "2 * sup_both >= sup_ant") for k in (1, 2, 3, 4)},
        "m_profile": " UNION ALL ".join(f"SELECT {k} AS size, count(*) AS n_sar, count(*) FILTER (WHERE 2 * sup_both >= sup_ant) AS n_violating FROM ({sars(k)})" for k in (1, 2, 3, 4)),
        "m_attack": f"{base()}, h AS (SELECT b FROM bi WHERE i = (SELECT min(i) FROM it WHERE NOT secret)) SELECT bi.i AS consequent, count(*) AS hits, round(CAST(count(*) AS DOUBLE) / (SELECT count(*) FROM h), 6) AS conf FROM bi JOIN h ON bi.b = h.b JOIN it ON it.i = bi.i AND it.secret GROUP BY bi.i",
        "m_group_exposure": f"{base()}, sg AS (SELECT bi.b, coalesce(string_agg(bi.i, '|' ORDER BY bi.i) FILTER (WHERE NOT it.secret), '') AS signature FROM bi JOIN it ON it.i = bi.i GROUP BY bi.b), sz AS (SELECT signature, count(*) AS group_size FROM sg GROUP BY signature HAVING count(*) >= 5) SELECT sg.signature, bi.i AS consequent, count(*) AS hits, group_size, round(CAST(count(*) AS DOUBLE) / group_size, 6) AS share FROM sg JOIN sz ON sg.signature = sz.signature JOIN bi ON bi.b = sg.b JOIN it ON it.i = bi.i AND it.secret GROUP BY sg.signature, bi.i, group_size",
        "m_policy_merge": "WITH f AS (SELECT DISTINCT m FROM (SELECT o_custkey, min(p_brand) AS m FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey)) SELECT DISTINCT p_brand AS item, p_brand IN (SELECT m FROM f) AS is_sensitive FROM part",
        "l_node_loss": f"{base()}{TREE} SELECT name, n_leaves, round(loss, 6) AS loss FROM na",
        "l_gil": f"{base()}{TREE} SELECT name, mass, round(mass * loss, 6) AS gil, round(mass * (1 - loss), 6) AS residual FROM na",
        "l_split_gain": f"{base()}{TREE} SELECT 'ALL' AS name, round((SELECT mass * loss FROM na WHERE name = 'ALL') - (SELECT sum(mass * loss) FROM na WHERE name LIKE 'L1.%'), 6) AS gain UNION ALL SELECT name, round(mass * loss, 6) FROM na WHERE name LIKE 'L1.%'",
        "t_fanout_tree": f"{base()}{TREE} SELECT name, is_leaf, CAST(n_leaves AS INTEGER) AS n_leaves, CAST(lo AS INTEGER) AS lo, CAST(hi AS INTEGER) AS hi FROM na",
        "op_subtree_range": f"{base()}{TREE} SELECT name, n_leaves AS n FROM na WHERE NOT is_leaf",
        "t_attr_tree": "WITH x AS (SELECT DISTINCT p_type, p_brand FROM part) SELECT CAST(p_type AS VARCHAR) AS name, CAST(count(*) AS INTEGER) AS n_leaves FROM x GROUP BY p_type UNION ALL SELECT 'ALL', CAST(count(*) AS INTEGER) FROM x",
        "t_apply_cut": f"{base()}{TREE}, g AS (SELECT DISTINCT bi.b, 'L1.' || CAST(k // 4 AS VARCHAR) AS n FROM bi JOIN pub ON pub.i = bi.i), s AS (SELECT b, string_agg(n, '|' ORDER BY n) AS items FROM g GROUP BY b) SELECT items, count(*) AS weight FROM s GROUP BY items",
        "l_hide_loss": f"{base()} SELECT round(CAST(sum(sup) FILTER (WHERE secret) AS DOUBLE) / sum(sup), 6) AS avg_loss FROM it",
        "s_hide_all": f"{base()} SELECT i AS item, CASE WHEN secret THEN 'suppressed' ELSE 'kept' END AS reason, sup AS support, CASE WHEN secret THEN 1.0 ELSE 0.0 END AS loss FROM it",
        "s_residual": "SELECT CAST(NULL AS VARCHAR) AS antecedent, CAST(NULL AS VARCHAR) AS consequent, CAST(NULL AS BIGINT) AS sup_both, CAST(NULL AS BIGINT) AS sup_ant, CAST(NULL AS DOUBLE) AS conf WHERE false",
        "t_specialize_residual": "SELECT CAST(NULL AS INTEGER) AS size, CAST(NULL AS BIGINT) AS sup_both, CAST(NULL AS BIGINT) AS sup_ant WHERE false",
        "u_truthful": "SELECT CAST(NULL AS INTEGER) AS size, CAST(NULL AS BIGINT) AS support WHERE false",
        "m_public_adversary": " UNION ALL ".join(f"SELECT * FROM ({sars(k, '10 * sup_both >= 3 * sup_ant AND NOT list_has_any(string_split(antecedent, chr(124)), (SELECT list(i) FROM it WHERE secret))', ANY)})" for k in (1, 2)),
        "l_payoff": f"WITH r AS ({sars(3, '10 * sup_both >= 3 * sup_ant', ANY)}), h AS (SELECT unnest(string_split(antecedent, '|') || [consequent]) AS item FROM r), c AS (SELECT item, count(*) AS n FROM h GROUP BY item), s AS ({base(max_len=ANY)} SELECT i AS item, sup FROM it) SELECT s.item, coalesce(n, 0) AS n_rules, sup AS support, round(CAST(coalesce(n, 0) AS DOUBLE) / sup, 6) AS payoff FROM s LEFT JOIN c ON c.item = s.item",
        "r_keep_sized": f"{base(max_len=ANY)}, z AS (SELECT b, count(*) AS n, CAST(('0x' || substr(md5('k42n:' || CAST(b AS VARCHAR)), 1, 8)) AS BIGINT) / 4294967296.0 AS u FROM bi GROUP BY b) SELECT CAST(n AS INTEGER) AS n, CAST(sum(least(n, CASE WHEN u < 0.25 THEN 0 WHEN u < 0.5 THEN 1 ELSE 2 END)) AS BIGINT) AS kept FROM z GROUP BY n",
        "r_keep": f"{base()}, u AS (SELECT bi.b, bi.i, CAST(('0x' || substr(md5('k42:' || CAST(bi.b AS VARCHAR) || ':' || CAST(it.id AS VARCHAR)), 1, 8)) AS BIGINT) / 4294967296.0 < 0.5 AS stays FROM bi JOIN it ON it.i = bi.i) SELECT b AS basket_id, coalesce(string_agg(i, '|' ORDER BY i) FILTER (WHERE stays), '') AS kept FROM u GROUP BY b",
        "r_noisy": f"{base(max_len=3)}, bs AS (SELECT DISTINCT b FROM bi), g AS (SELECT bs.b, it.i, it.id, bi.i IS NOT NULL AS has FROM bs CROSS JOIN it LEFT JOIN bi ON bi.b = bs.b AND bi.i = it.i), n AS (SELECT b, has, CAST(('0x' || substr(md5(CASE WHEN has THEN 'k42:' ELSE 'i42:' END || CAST(b AS VARCHAR) || ':' || CAST(id AS VARCHAR)), 1, 8)) AS BIGINT) / 4294967296.0 < 0.5 AS hit FROM g) SELECT b AS basket_id, count(*) FILTER (WHERE hit) AS n_noisy, count(*) FILTER (WHERE has AND NOT hit) AS n_lost FROM n GROUP BY b",
        "w_lenfilter": "WITH p AS (SELECT l_orderkey, count(DISTINCT p_brand) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey) SELECT count(*) AS n, count(*) FILTER (WHERE n <= 5) AS n_kept, CAST(max(n) AS INTEGER) AS longest FROM p",
        "w_prefix": "WITH p AS (SELECT l_orderkey, count(DISTINCT p_brand) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey) SELECT l_orderkey AS basket_id, CAST(n AS INTEGER) AS n FROM p ORDER BY p.n, l_orderkey LIMIT 1000",
        "op_pairs_theta": f"{base(max_len=1000000)}, un AS {level(2)} SELECT s1 AS first, s2 AS second, n FROM un",
        "op_rollup_support": "SELECT p_type, p_brand, count(DISTINCT l_orderkey) AS tx_support FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ROLLUP (p_type, p_brand)",
        "op_cube_status": f"{base()}, m AS (SELECT secret AS is_sensitive, CASE WHEN secret THEN 'suppressed' ELSE 'kept' END AS reason, sup FROM it) SELECT is_sensitive, reason, count(*) AS n, CAST(sum(sup) AS BIGINT) AS support FROM m GROUP BY CUBE (is_sensitive, reason)",
        "op_anti_suppress": f"{base()} SELECT bi.b AS basket_id, count(*) AS n FROM bi JOIN it ON it.i = bi.i AND NOT it.secret GROUP BY bi.b",
        "op_payoff_rank": f"{base()} SELECT i AS item, CAST(rank() OVER (ORDER BY sup DESC) AS INTEGER) AS place, CAST(ntile(4) OVER (ORDER BY sup DESC, i) AS INTEGER) AS quarter FROM it",
        "op_running_loss": f"{base()} SELECT i AS item, CAST(sum(sup) OVER (ORDER BY sup, i ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM it",
        "op_policy_asof": "WITH x AS (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_purchase FROM events) SELECT event_id, last_purchase FROM x WHERE event_type = 'error'",
        "fn_arrays": f"{base()}, z AS (SELECT bi.b, it.id FROM bi JOIN it ON it.i = bi.i) SELECT b AS basket_id, CAST(count(*) FILTER (WHERE id > 2) + 2 AS INTEGER) AS n_union, CAST(count(*) FILTER (WHERE id <= 3) AS INTEGER) AS n_both, CAST(sum(id) AS INTEGER) AS total, max(id) > 20 AS any_high, max(id) < 20 AS all_low FROM z GROUP BY b",
        "op_set_union": "SELECT p_brand AS item FROM part WHERE p_type = 'PROMO' UNION SELECT p_brand FROM part WHERE p_type = 'SMALL'",
        "op_set_intersect": "SELECT p_brand AS item FROM part WHERE p_type = 'PROMO' INTERSECT SELECT p_brand FROM part WHERE p_type = 'SMALL'",
        "op_set_except": "WITH p AS (SELECT l_orderkey AS b, p_name AS i FROM lineitem JOIN part ON l_partkey = p_partkey), x AS (SELECT i FROM p EXCEPT ALL SELECT * FROM (SELECT DISTINCT i FROM p WHERE b < 40)) SELECT i AS item, count(*) AS n FROM x GROUP BY i",
        "op_semi_node": f"{base()}{TREE} SELECT DISTINCT b AS basket_id FROM bi SEMI JOIN (SELECT i FROM pub WHERE k < 4 * (SELECT CASE WHEN max(np) > 16 THEN 4 ELSE 1 END FROM pub)) f ON f.i = bi.i",
        "op_loss_outer": f"{base(max_len=ANY)}, f AS (SELECT i, count(*) AS n FROM bi JOIN sizes ON bi.b = sizes.b WHERE sizes.n = 12 GROUP BY i) SELECT it.i AS item, coalesce(n, 0) AS n FROM it LEFT JOIN f ON f.i = it.i",
        "op_grouping_sets": "SELECT p_type, p_brand, count(*) AS n, max(p_size) AS largest FROM part GROUP BY GROUPING SETS ((p_type), (p_brand), ())",
        "op_contains": f"{base(max_len=ANY)} SELECT bi.b AS basket_id, CAST(count(*) AS INTEGER) AS n FROM bi JOIN it ON it.i = bi.i GROUP BY bi.b HAVING count(*) FILTER (WHERE it.id <= 2) = 2",
        "op_top_rules": f"SELECT antecedent, consequent, sup_both FROM ({sars(1, max_len=ANY)}) ORDER BY sup_both DESC, antecedent, consequent LIMIT 20",
        **{name: "SELECT p_brand AS item, count(DISTINCT l_orderkey) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand" for name in ("src_text", "src_pairs_csv", "src_pairs_json", "src_pairs_orc", "src_pairs_parquet")},
        "src_decode": f"{base(max_len=ANY)} SELECT b AS basket_id, string_agg(i, '|' ORDER BY i) AS items FROM bi GROUP BY b",
        "src_document_words": r"WITH w AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS item FROM documents), t AS (SELECT item, count(*) AS support FROM w GROUP BY item) SELECT item, support FROM t ORDER BY support DESC, item LIMIT 50",
        "st_sliding_support": "WITH x AS (SELECT user_id, event_type, CAST(ts AS DATE) - CAST(k AS INTEGER) AS d FROM events, (VALUES (0), (1)) v(k)), g AS (SELECT user_id, d, count(DISTINCT event_type) AS n FROM x GROUP BY 1, 2) SELECT CAST(n AS INTEGER) AS n_items, count(*) AS n FROM g GROUP BY n",
        "st_frozen": "SELECT CAST(CASE WHEN event_type = 'error' THEN 0 ELSE 1 END AS INTEGER) AS n_items, count(*) AS n FROM events GROUP BY 1",
        "st_session_support": "WITH x AS (SELECT user_id, event_type, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS f FROM events), s AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM x), g AS (SELECT user_id, k, count(DISTINCT event_type) AS n FROM s GROUP BY 1, 2) SELECT CAST(n AS INTEGER) AS n_items, count(*) AS n FROM g GROUP BY n",
        "fn_uniform": "SELECT o_orderkey, round(CAST(('0x' || substr(md5('x:' || CAST(o_orderkey AS VARCHAR)), 1, 8)) AS BIGINT) / 4294967296.0, 9) AS u FROM orders",
        "fn_json": "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1",
        "st_running_support": "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS item_id, count(*) AS support FROM events GROUP BY 1",
        "st_window_support": "WITH x AS (SELECT user_id, CAST(ts AS DATE) AS d, count(DISTINCT event_type) AS n FROM events GROUP BY 1, 2) SELECT CAST(n AS INTEGER) AS n_items, count(*) AS n FROM x GROUP BY n",
        "src_sessions": "WITH x AS (SELECT user_id, CAST(ts AS DATE) AS d, count(DISTINCT event_type) AS n FROM events GROUP BY 1, 2) SELECT CAST(n AS INTEGER) AS n_items, count(*) AS n FROM x WHERE n <= 5 GROUP BY n",
        "src_records": "WITH x AS (SELECT d.doc_id, unnest([CAST('lang=' || lang AS VARCHAR), 'source=' || source, 'quality=' || CAST(quality AS VARCHAR), CASE WHEN toxic = 1 THEN 'toxic=1' END]) AS i FROM documents d JOIN labels l ON d.doc_id = l.doc_id) SELECT i AS item, i = 'toxic=1' AS is_sensitive, count(*) AS support FROM x WHERE i IS NOT NULL GROUP BY i",
        "x_table1_support": f"{base('p_type', ANY)} SELECT i AS item, sup AS support FROM it",
        "x_table1_sars": " UNION ALL ".join(f"SELECT {k} AS size, count(*) AS n_sar, count(*) FILTER (WHERE 2 * sup_both >= sup_ant) AS n_violating FROM ({sars(k, max_len=ANY, item='p_type')}) HAVING count(*) > 0" for k in range(1, 6)),
        "x_table1_trie": " UNION ALL ".join(f"SELECT {k} AS depth, count(*) AS n_nodes, CAST(sum(n) AS BIGINT) AS support FROM ({base('p_type', ANY)} SELECT n FROM {level(k)}) HAVING count(*) > 0" for k in range(1, 7)),
        "x_table1_covers": f"{base('p_type', ANY)} SELECT s1 || '|' || s2 AS itemset, CAST(n AS BIGINT) AS tx_support FROM {level(2)}",
        "x_table1_suppress": values({"rho": "VARCHAR", "suppress": "DOUBLE", "specialize": "DOUBLE", "optimum": "DOUBLE"}, [("0.5", 0.3125, 0.3125, 0.3125), ("0.7", 0.1875, 0.1875, 0.1875)]),
        "x_ex31_loss": f"{base('p_type', ANY)}, p AS (SELECT *, row_number() OVER (PARTITION BY secret ORDER BY i) AS k, count(*) OVER (PARTITION BY secret) AS np FROM it) SELECT round(sum(CASE WHEN secret AND k = np THEN CAST(sup AS DOUBLE) WHEN NOT secret AND k <= np // 2 THEN CAST(sup AS DOUBLE) * (np // 2) / np ELSE 0 END) / sum(sup), 9) AS avg_loss FROM p",
    }
    return out | brute()
