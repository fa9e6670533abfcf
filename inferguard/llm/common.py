"""Shared pieces: shared-folder tables, whole-text batches, word arrays, components."""

from __future__ import annotations

import re
import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The six ASCII white-space characters of the contracts.
ASCII_SPACE = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
WORDS = re.compile(WORD)
#: Bytes of text, and rows, that one step of a Python worker holds as arrays.
STEP_CHARS, STEP_ROWS = 1_500_000, 8_192


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor can reach: spark.checkpoint.dir, or where that is unset a folder of the warehouse."""
    found = spark.conf.get("spark.checkpoint.dir", None) or f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/inferguard-stored"
    return found.rstrip("/")


def stored(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def discard(df: DataFrame) -> None:
    """Delete what ``stored`` wrote, once nothing reads it any more."""
    spark = df.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(df.stored_at)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def free_shuffles(spark: SparkSession) -> None:
    """Let the context cleaner drop shuffle files of jobs that are over."""
    import gc

    gc.collect()
    spark._jvm.System.gc()


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def text_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """Only the columns a method reads, under names of our own."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *keep)


def steps(batches: Iterator[pa.RecordBatch], limit: int = STEP_CHARS, rows: int = STEP_ROWS) -> Iterator[pa.RecordBatch]:
    """Slices of at most ``limit`` bytes of text (a longer text comes alone) and ``rows`` rows."""
    for batch in batches:
        if batch.num_rows == 0:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_pylist()
        start = total = 0
        for i, n in enumerate(sizes):
            if i - start == rows or total and total + n > limit:
                yield batch.slice(start, i - start)
                start, total = i, 0
            total += n
        yield batch.slice(start)
        # Else a worker would keep what this batch took at most.
        pa.default_memory_pool().release_unused()


def one_of_each(docs: DataFrame, kept: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """The rows of ``docs`` named by ``kept`` (doc_id, hash of the text, n): one of each name, though n rows have it."""
    named = docs.select("*", F.col(id_col).cast("long").alias("__id"), F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit(""))).alias("__sig"))
    kept = stored(kept, "kept")

    def having(condition: str) -> DataFrame:
        k = kept.where(condition)
        return named.join(k, named["__id"].eqNullSafe(k["doc_id"]) & (named["__sig"] == k["sig"]), "left_semi")

    out = having("n = 1")
    if not kept.where("n > 1").isEmpty():
        out = out.unionByName(having("n > 1").dropDuplicates(["__id", "__sig"]))
    return out.drop("__id", "__sig")


def set_aside(docs: DataFrame, taken: Iterable[str], used: Iterable[str]) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]]:
    """``docs`` with columns that an operator would overwrite under names of no meaning, and the way back to its columns."""
    used = set(used)
    low = {c.lower() for c in taken}
    clash = {c: f"own_{i}_{uuid.uuid4().hex[:6]}" for i, c in enumerate(docs.columns) if c.lower() in low and c not in used}
    return docs.withColumnsRenamed(clash), lambda out: out.select(*[F.col(clash.get(c, c)).alias(c) for c in docs.columns])


def word_array(text: Column) -> Column:
    """All words of a text, natively; empty for null."""
    spaced = F.translate(F.coalesce(text, F.lit("")), ASCII_SPACE[1:], " " * 5)
    return F.filter(F.split(spaced, " "), lambda w: w != "")


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """Connected components of edges ``(a, b)``: rows ``(node, root)`` with root the least node.

    Alternates contraction to the least neighbour over larger and smaller neighbours; each
    round is one aggregation and one join, cut by a written table. Nothing reaches the
    driver but two counters.
    """
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    state = None
    for _ in range(rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.*").where("u <> v").distinct()
        after = stored(small, "edges")
        seen = after.agg(F.count("*"), F.sum(F.hash("u", "v").cast("long"))).first()
        discard(now)
        now = after
        if seen == state:
            break
        state = seen
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
