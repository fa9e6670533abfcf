"""Streams: basket windows, a frozen mapping into quarantine, supports and a drift monitor.

The guarantee is a property of the whole published set, so what a frozen mapping lets through
waits in quarantine until ``release`` has checked the union.
"""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.rules import violations
from ..operators.suppress import Mapping
from ..sources.baskets import fold


def apply_frozen(stream: DataFrame, mapping: Mapping) -> DataFrame:
    """Map-only; works on streams and tables of (basket_id, items, weight)."""
    return mapping.apply(stream)


def stream_baskets(events: DataFrame, window: str, slide: str | None = None, gap: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """(user_id, start, end, items): tumbling, sliding or (with ``gap``) session windows."""
    span = F.session_window("ts", gap) if gap else F.window("ts", window, slide) if slide else F.window("ts", window)
    seen = events.withWatermark("ts", watermark).groupBy("user_id", span.alias("span")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return seen.select("user_id", F.col("span.start").alias("start"), F.col("span.end").alias("end"), "items")


def stream_items(events: DataFrame, window: str, slide: str | None = None) -> DataFrame:
    """(user_id, start, end, item), each once: the baskets of tumbling or sliding windows as rows, which ``basket_sizes`` counts.

    The state is one key a row, asked and written row by row: no set of items is built, sorted or kept on the heap. Windows stay open, as in complete mode.
    """
    span = F.window("ts", window, slide) if slide else F.window("ts", window)
    rows = events.select("user_id", span.alias("span"), F.col("event_type").alias("item"))
    return rows.select("user_id", F.col("span.start").alias("start"), F.col("span.end").alias("end"), "item").dropDuplicates()


def basket_sizes(rows: DataFrame) -> DataFrame:
    """(user_id, start, end, n_items) of rows as ``stream_items`` gives them; a basket of nulls alone has no item."""
    return rows.groupBy("user_id", "start", "end").agg(F.count("item").cast("int").alias("n_items"))


def running_support(stream: DataFrame) -> DataFrame:
    return stream.select(F.explode("items").alias("item_id"), "weight").groupBy("item_id").agg(F.sum("weight").alias("support"))


class DriftMonitor:
    """foreachBatch sink: keeps folded baskets in the given path and alerts at rho or above.

    Antecedents of every size are looked at unless ``max_size`` names a weaker adversary.
    ``n_rules`` is what the last look found, 0 too; ``alerts`` lists only the looks that found any.
    """

    def __init__(self, path: str, sensitive, rho, max_size: int | None = None):
        self.path, self.sensitive, self.rho, self.max_size = path, set(sensitive), rho, max_size
        self.alerts: list[tuple[int, int]] = []
        self.n_rules = 0

    def __call__(self, batch: DataFrame, epoch: int) -> None:
        fold(batch).write.mode("overwrite").parquet(f"{self.path}/epoch={epoch}")
        so_far = fold(batch.sparkSession.read.parquet(self.path))
        self.n_rules = violations(so_far, self.sensitive, self.rho, max_size=self.max_size).count()
        if self.n_rules:
            self.alerts.append((epoch, self.n_rules))


def release(quarantine: DataFrame, published: DataFrame, sensitive, rho) -> DataFrame:
    """The union, if it is safe; else an error with an offender."""
    both = published.select("items", "weight").unionByName(quarantine.select("items", "weight"))
    bad = violations(fold(both), sensitive, rho, fail_fast=True)
    if not bad.isEmpty():
        raise ValueError(f"not released: {bad.first().asDict()}")
    return both


_STORE = "spark.sql.streaming.stateStore"
_PARTITIONS = "spark.sql.shuffle.partitions"

#: Open windows lie in local files under a small native cache, not on the heap, and a partition's store is closed after its task.
STATE = {
    f"{_STORE}.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    f"{_STORE}.unloadOnCommit": "true",
    f"{_STORE}.rocksdb.changelogCheckpointing.enabled": "true",
    f"{_STORE}.rocksdb.boundedMemoryUsage": "true",
    f"{_STORE}.rocksdb.maxMemoryUsageMB": "32",
    f"{_STORE}.rocksdb.writeBufferSizeMB": "2",
    f"{_STORE}.rocksdb.trackTotalNumberOfRows": "false",
}


@contextmanager
def state_in_files(spark: SparkSession):
    """Streams started inside keep their state by ``STATE``; the session has its own settings again afterwards.

    What a closed store leaves in native memory adds up where driver and executors are one process, so there are two a core there at most.
    """
    context, wanted = spark.sparkContext, dict(STATE)
    if context._jsc.sc().isLocal():
        wanted[_PARTITIONS] = str(min(int(spark.conf.get(_PARTITIONS)), 2 * context.defaultParallelism))
    own = {k: spark.conf.get(k, None) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in own.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def run_available(stream: DataFrame, path: str, mode: str = "append") -> DataFrame:
    """Drive a stream over what is there into files under ``path``, a folder that every executor reaches.

    The driver holds no row of the result and no heap holds the state. A repeated epoch writes over its own files; in complete mode the newest stands for all.
    """
    epochs = {}

    def keep(batch: DataFrame, epoch: int) -> None:
        epochs[epoch] = f"{path}/rows/epoch={epoch}"
        batch.write.mode("overwrite").parquet(epochs[epoch])

    with state_in_files(stream.sparkSession):
        query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").foreachBatch(keep).trigger(availableNow=True).start()
    query.awaitTermination()
    kept = [epochs[e] for e in sorted(epochs)]
    if not kept:
        return stream.sparkSession.createDataFrame([], stream.schema)
    return stream.sparkSession.read.schema(stream.schema).parquet(*(kept[-1:] if mode == "complete" else kept))
