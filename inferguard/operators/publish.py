"""Writing a publication, refused where the guarantee does not hold."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..sources.baskets import Dataset, fold
from .rules import violations
from .suppress import Mapping


class Unsafe(RuntimeError):
    pass


def publish(data: Dataset, mapping: Mapping, rho, path: str, verify: bool = True) -> None:
    """Baskets by length band, the mapping and its trace, under ``path``."""
    spark = data.baskets.sparkSession
    out = mapping.apply(data.baskets)
    if verify:
        bad = violations(fold(out), mapping.catalog.sensitive - mapping.suppressed, rho, fail_fast=True, max_size=mapping.options.get("max_size"))
        if not bad.isEmpty():
            raise Unsafe(f"rules at or above rho remain, such as {bad.first().asDict()}")
    banded = out.withColumn("length_band", F.least(F.size("items"), F.lit(32)))
    banded.write.mode("overwrite").partitionBy("length_band").parquet(f"{path}/baskets")
    mapping.table(spark).write.mode("overwrite").parquet(f"{path}/mapping")
    trace = [(str(t),) for t in mapping.trace]
    spark.createDataFrame(trace, "step string").write.mode("overwrite").parquet(f"{path}/trace")
