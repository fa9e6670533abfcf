"""Readers and encodings that turn tables and files into baskets of item ids."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F


@dataclass
class Dataset:
    """baskets (basket_id, items, weight) and items (item_id, item, is_sensitive, support)."""

    baskets: DataFrame
    items: DataFrame

    def catalog(self) -> "Catalog":
        """The item list on the driver: one row per item of the universe, not of the data."""
        if not hasattr(self, "_catalog"):
            self._catalog = self._collect()
        return self._catalog

    def _collect(self) -> "Catalog":
        rows = self.items.orderBy("item_id").collect()
        return Catalog({r["item_id"]: r["item"] for r in rows}, frozenset(r["item_id"] for r in rows if r["is_sensitive"]), {r["item_id"]: r["support"] for r in rows})

    def folded(self) -> DataFrame:
        """Equal baskets folded, kept for the loops that read it again (spills to disk)."""
        if not hasattr(self, "_folded"):
            self._folded = fold(self.baskets).persist()
        return self._folded

    def release(self) -> None:
        if hasattr(self, "_folded"):
            self._folded.unpersist()
            del self._folded


@dataclass
class Catalog:
    names: dict[int, str]
    sensitive: frozenset[int]
    support: dict[int, int]

    @property
    def public(self) -> list[int]:
        return [i for i in sorted(self.names) if i not in self.sensitive]


def load_table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read_transactions_text(spark: SparkSession, path: str, sep: str = " ") -> DataFrame:
    """One transaction per line -> (basket, item); empty tokens are dropped."""
    lines = spark.read.text(path).withColumn("basket", F.monotonically_increasing_id())
    return lines.select("basket", F.explode(F.array_distinct(F.split("value", sep))).alias("item")).where("item <> ''")


def read_pairs(spark: SparkSession, path: str, fmt: str, basket: str = "basket", item: str = "item") -> DataFrame:
    """(basket, item) rows from csv, json, orc or parquet, with a fixed schema."""
    reader = spark.read.schema(f"`{basket}` string, `{item}` string")
    df = reader.csv(path, header=True) if fmt == "csv" else reader.format(fmt).load(path)
    return df.select(F.col(basket).alias("basket"), F.col(item).alias("item"))


# Encodings: (basket, item) rows of the given tables.


def order_items(spark: SparkSession, sf_dir: str, item: str = "p_brand") -> DataFrame:
    lines = load_table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey")
    if item == "l_partkey":
        return lines.select(F.col("l_orderkey").alias("basket"), F.col("l_partkey").cast("string").alias("item"))
    part = load_table(spark, sf_dir, "part", "p_partkey", item)
    return lines.join(part, lines.l_partkey == part.p_partkey).select(F.col("l_orderkey").alias("basket"), F.col(item).alias("item"))


def customer_items(spark: SparkSession, sf_dir: str, item: str = "p_brand") -> DataFrame:
    orders = load_table(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    pairs = order_items(spark, sf_dir, item)
    return pairs.join(orders, pairs.basket == orders.o_orderkey).select(F.col("o_custkey").alias("basket"), "item")


def session_items(spark: SparkSession, sf_dir: str, item: str = "k") -> DataFrame:
    events = load_table(spark, sf_dir, "events", "user_id", "ts", "event_type", "props")
    value = F.get_json_object("props", "$.k") if item == "k" else F.col("event_type")
    return events.select(F.concat_ws(":", F.col("user_id").cast("string"), F.to_date("ts").cast("string")).alias("basket"), value.alias("item"))


def document_words(spark: SparkSession, sf_dir: str, vocabulary: int = 50) -> DataFrame:
    """Words of documents, the ``vocabulary`` of widest use."""
    docs = load_table(spark, sf_dir, "documents", "doc_id", "text")
    words = docs.select(F.col("doc_id").alias("basket"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"(\p{L}+)")))).alias("item"))
    top = words.groupBy("item").count().orderBy(F.desc("count"), "item").limit(vocabulary).select("item")
    return words.join(F.broadcast(top), "item").select("basket", "item")


def record_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_table(spark, sf_dir, "documents", "doc_id", "lang", "source").join(load_table(spark, sf_dir, "labels"), "doc_id")
    pair = lambda c: F.concat(F.lit(f"{c}="), F.col(c).cast("string"))
    return docs.select(F.col("doc_id").alias("basket"), F.explode(F.array(pair("lang"), pair("source"), pair("quality"), F.when(F.col("toxic") == 1, F.lit("toxic=1")))).alias("item")).where("item is not null")


ENCODINGS = {
    "E1": lambda s, d: order_items(s, d, "p_brand"),
    "E2": lambda s, d: order_items(s, d, "p_type"),
    "E3": lambda s, d: order_items(s, d, "p_name"),
    "E4": lambda s, d: order_items(s, d, "l_partkey"),
    "E5": lambda s, d: customer_items(s, d, "p_brand"),
    "E6": lambda s, d: customer_items(s, d, "l_partkey"),
    "E7": lambda s, d: session_items(s, d, "k"),
    "E7b": lambda s, d: session_items(s, d, "event_type"),
    "E8": document_words,
    "E10": record_items,
}


def choose_sensitive(names: DataFrame, share: float, seed: str = "s42") -> DataFrame:
    """(item, is_sensitive): the first round(share * count) items in MD5 order; shares nest."""
    order = W.orderBy(F.md5(F.concat_ws(":", F.lit(seed), "item")))
    total = names.agg(F.floor(F.count("*") * share + 0.5).alias("wanted"))
    return names.select("item", F.row_number().over(order).alias("nth")).crossJoin(F.broadcast(total)).select("item", (F.col("nth") <= F.col("wanted")).alias("is_sensitive"))


def merge_preferences(prefs: DataFrame, catalog: DataFrame) -> DataFrame:
    """(user, item) wishes -> one global policy over the catalog (item)."""
    wished = prefs.select("item").distinct().withColumn("wish", F.lit(True))
    return catalog.select("item").distinct().join(wished, "item", "left").select("item", F.coalesce("wish", F.lit(False)).alias("is_sensitive"))


def encode(pairs: DataFrame, policy: DataFrame | None = None, max_len: int | None = None, share: float = 0.4, seed: str = "s42") -> Dataset:
    """Dictionary-encode (basket, item): ids by name order; null items are dropped; longer baskets too."""
    clean = pairs.where("basket is not null and item is not null").select("basket", F.col("item").cast("string").alias("item"))
    if policy is not None and policy.groupBy("item").agg(F.countDistinct("is_sensitive").alias("n")).where("n > 1").limit(1).count():
        raise ValueError("an item is both sensitive and public")
    names = clean.select("item").distinct()
    policy = choose_sensitive(names, share, seed) if policy is None else policy
    coded = policy.select("item", "is_sensitive").distinct().withColumn("item_id", F.row_number().over(W.orderBy("item")))
    baskets = clean.join(F.broadcast(coded), "item").groupBy("basket").agg(F.array_sort(F.collect_set("item_id")).alias("items"))
    baskets = baskets.select(F.col("basket").alias("basket_id"), "items", F.lit(1).cast("long").alias("weight"))
    if max_len is not None:
        baskets = baskets.where(F.size("items") <= max_len)
    support = baskets.select(F.explode("items").alias("item_id"), "weight").groupBy("item_id").agg(F.sum("weight").alias("support"))
    items = coded.join(support, "item_id", "left").select("item_id", "item", "is_sensitive", F.coalesce("support", F.lit(0)).cast("long").alias("support"))
    return Dataset(baskets, items)


def decode(baskets: DataFrame, items: DataFrame) -> DataFrame:
    """(basket_id, items) with names again."""
    rows = baskets.select("basket_id", F.explode("items").alias("item_id")).join(F.broadcast(items.select("item_id", "item")), "item_id")
    return rows.groupBy("basket_id").agg(F.array_sort(F.collect_list("item")).alias("items"))


def dataset(spark: SparkSession, sf_dir: str, encoding: str = "E1", max_len: int | None = 5, share: float = 0.4, only: int | None = None) -> Dataset:
    """An encoding with the default policy; ``only`` keeps that many items, nested by MD5 order.

    The kept items are sensitive as they are among all, so a larger choice extends a smaller one.
    """
    pairs = ENCODINGS[encoding](spark, sf_dir)
    policy = None
    if encoding == "E7b":
        policy = pairs.select("item").distinct().withColumn("is_sensitive", F.col("item") == "error")
    if encoding == "E10":
        policy = pairs.select("item").distinct().withColumn("is_sensitive", F.col("item") == "toxic=1")
    if only is not None:
        names = pairs.where("item is not null").select(F.col("item").cast("string").alias("item")).distinct()
        kept = names.orderBy(F.md5(F.concat_ws(":", F.lit("d42"), "item"))).limit(only)
        policy = (choose_sensitive(names, share) if policy is None else policy).join(F.broadcast(kept), "item", "left_semi")
        pairs = pairs.join(F.broadcast(kept), "item", "left_semi")
    return encode(pairs, policy, max_len, share)


def literal(spark: SparkSession, baskets: dict[int, str], sensitive: str) -> Dataset:
    rows = [(b, i) for b, items in baskets.items() for i in items.split()]
    pairs = spark.createDataFrame(rows, "basket long, item string")
    return encode(pairs, pairs.select("item").distinct().withColumn("is_sensitive", F.col("item").isin(sensitive.split())))


# The worked data.
TABLE_1 = {1: "a1 b1 b2 alpha gamma", 2: "a1 a2 b2", 3: "a2 b2", 4: "a2 gamma", 5: "a1 b2 alpha gamma"}
EXAMPLE_31 = {1: "wine fish s1 s2", 2: "wine beef", 3: "beer"}


def table_1(spark: SparkSession) -> Dataset:
    return literal(spark, TABLE_1, "alpha gamma")


def example_31(spark: SparkSession) -> Dataset:
    return literal(spark, EXAMPLE_31, "s1 s2")


def fold(baskets: DataFrame, *keys: str) -> DataFrame:
    """Equal itemsets become one row with the sum of their weights; empty ones go."""
    return baskets.where(F.size("items") > 0).groupBy(*keys, "items").agg(F.sum("weight").alias("weight"))


def prefix(baskets: DataFrame, n: int) -> DataFrame:
    """The n shortest baskets, ties by basket_id."""
    return baskets.orderBy(F.size("items"), "basket_id").limit(n)
