"""The experiment workloads: one grid point at a time, each method reported on its own."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.hierarchy import Hierarchy
from ..operators.inject import beta_from_rho, keep_and_inject
from ..operators.loss import inject_loss
from ..operators.rules import LevelBudgetExceeded
from ..operators.specialize import topdown_specialize
from ..operators.suppress import greedy_suppress, hide_all_sensitive
from ..sources.baskets import Dataset, dataset

COLUMNS = "workload string, param string, value string, method string, n_baskets long, n_items long, avg_loss double, n_sensitive_suppressed int, n_public_suppressed int, n_published_nodes int, seconds double, note string"


def tree_of(data: Dataset, fanout: int = 4) -> Hierarchy:
    c = data.catalog()
    return Hierarchy.fanout({i: c.names[i] for i in c.public}, fanout, first_id=max(c.names))


def all_items_tree(data: Dataset, fanout: int = 4) -> Hierarchy:
    """The tree of ``tree_of`` with the sensitive items as further leaves, each beside its nearest public item before it.

    Without those leaves it is the tree that specialization uses, node for node.
    """
    c, t = data.catalog(), tree_of(data, fanout)
    children = dict(t.children)
    for s in sorted(c.sensitive):
        beside = max((p for p in c.public if p < s), default=min(c.public))
        at = t.parent[beside]
        children[at] = tuple(sorted((*children[at], s)))
    return Hierarchy(t.root, children, {**c.names, **t.names})


def run_point(name: str, spark: SparkSession, sf_dir: str, *, param: str = "", value: str = "", encoding: str = "E1", rho=0.5, fanout: int = 4, share: float = 0.4, max_len: int | None = 5, only: int | None = None, methods=("hide", "suppress", "specialize"), budget: int | None = 20_000_000) -> list[tuple]:
    """Rows of one grid point. A method over its level budget is reported as such, without a loss."""
    data = dataset(spark, sf_dir, encoding, max_len, share, only)
    data = Dataset(data.baskets.persist(), data.items.persist())
    c, n = data.catalog(), data.baskets.count()
    run = {
        "hide": lambda: hide_all_sensitive(data),
        "suppress": lambda: greedy_suppress(data, rho, budget=budget),
        "specialize": lambda: topdown_specialize(data, tree_of(data, fanout), rho, budget=budget),
    }
    rows = []
    for method in methods:
        began = time.perf_counter()
        if method == "inject":
            beta = beta_from_rho(rho)
            noisy = keep_and_inject(data.baskets, sorted(c.names), beta)
            lost = inject_loss(noisy, all_items_tree(data, fanout)).first()["avg_loss"]
            rows.append((name, param, value, method, n, len(c.names), round(lost, 6), 0, 0, 0, time.perf_counter() - began, ""))
            continue
        try:
            m = run[method]()
        except LevelBudgetExceeded as e:
            rows.append((name, param, value, method, n, len(c.names), None, None, None, None, time.perf_counter() - began, str(e)))
            continue
        # Seconds run to the end of publishing: choosing the mapping alone would be free for the naive baseline.
        m.apply(data.baskets).write.format("noop").mode("overwrite").save()
        gone = m.suppressed
        rows.append((name, param, value, method, n, len(c.names), round(float(m.avg_loss()), 6), len(gone & c.sensitive), len(gone - c.sensitive), len(set(m.target.values())), time.perf_counter() - began, ""))
    data.release()
    data.baskets.unpersist()
    data.items.unpersist()
    return rows


GRIDS = {
    "w_dataset": [("encoding", e, {"encoding": e}) for e in ("E1", "E7", "E3")],
    "w_length": [("max_len", k, {"max_len": k}) for k in (2, 3, 5, 9, None)] + [("encoding", e, {"encoding": e, "max_len": None}) for e in ("E5", "E6")],
    "w_rho": [("rho", r, {"rho": r}) for r in (0.1, 0.3, 0.5, 0.7, 0.9)],
    "w_fanout": [("fanout", f, {"fanout": f, "methods": ("specialize",)}) for f in (2, 4, 6, 8, 10)],
    "w_share": [("share", p, {"share": p}) for p in (0.1, 0.2, 0.3, 0.4, 0.5, 0.6)],
    "w_domain": [("items", k, {"encoding": "E3", "only": k}) for k in (16, 32, 48, 64)],
    "w_inject_size": [("max_len", k, {"max_len": k, "methods": ("specialize", "inject")}) for k in (2, 3, 5)],
    "w_inject_rho": [("rho", r, {"rho": r, "methods": ("specialize", "inject")}) for r in (0.3, 0.5, 0.7)],
}


def run_workload(name: str, spark: SparkSession, sf_dir: str, points: list | None = None, **options) -> DataFrame:
    """Every grid point of a workload (or the given values only), methods side by side."""
    rows = []
    for param, value, point in GRIDS[name]:
        if points is None or value in points:
            rows += run_point(name, spark, sf_dir, param=param, value=str(value), **{**options, **point})
    return spark.createDataFrame(rows, COLUMNS)


def losses_only(df: DataFrame) -> DataFrame:
    """Without the seconds, which differ from run to run."""
    return df.select("value", "method", "n_baskets", F.round("avg_loss", 6).alias("avg_loss"), "n_sensitive_suppressed", "n_public_suppressed")
