"""Language identification by the nearest of several clustered centroids per language.

Hashed character 1- to 3-grams of whole texts are weighted by TF-IDF, normalised and compared
with centroids by cosine. Document frequencies come from every training row; the centroids are
fitted on a bounded sample (``per_lang`` rows a language, ``max_fit`` rows in all).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import steps

#: Buckets of the n-gram hash, and rows whose vectors a worker holds at once.
SIZE, ROWS = 4096, 512


def gram_counts(texts: list[str | None]) -> np.ndarray:
    """(len(texts), SIZE) counts of hashed n-grams of the lower-cased whole texts, each by itself."""
    low = [f"  {(t or '').lower()}  " for t in texts]
    code = np.frombuffer("".join(low).encode("utf-32-le", "replace"), dtype=np.uint32)
    row = np.repeat(np.arange(len(low), dtype=np.int64) * SIZE, [len(t) for t in low])
    total = np.zeros(len(low) * SIZE, dtype=np.int32)
    mixed = np.zeros_like(code)
    for n in range(3):
        shifted = code[n:]
        mixed = (mixed[: len(shifted)] + shifted + np.uint32(n + 1)) * np.uint32(2654435761)
        mixed ^= mixed >> np.uint32(15)
        own = row[: len(shifted)] == row[n:]  # not across the end of a text
        total += np.bincount((row[: len(shifted)] + (mixed >> np.uint32(20)))[own], minlength=len(total)).astype(np.int32)
    return total.reshape(len(low), SIZE)


def weighted(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    x = np.log1p(counts) * idf
    norm = np.sqrt((x * x).sum(axis=1, keepdims=True))
    return x / np.where(norm > 0, norm, 1)


@dataclass
class Model:
    langs: list[str]  # of each centroid
    centroids: np.ndarray
    idf: np.ndarray
    floors: np.ndarray  # least cosine of each centroid's own fitting rows that is not rejected


def training(docs: DataFrame) -> DataFrame:
    """Rows that may be learned from: a language is given, and the id's checksum says so."""
    return docs.where(F.col("lang").isNotNull() & ~held_out())


def held_out():
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def _frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen, rows = np.zeros(SIZE, dtype=np.int64), 0
    for batch in steps(batches, rows=ROWS):
        seen += (gram_counts(batch.column("text").to_pylist()) > 0).sum(axis=0)
        rows += batch.num_rows
    yield pa.RecordBatch.from_arrays([pa.array(np.arange(SIZE + 1, dtype=np.int32)), pa.array(np.r_[seen, rows])], ["bucket", "n"])


def _sparse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in steps(batches, rows=ROWS):
        counts = gram_counts(batch.column("text").to_pylist())
        cells = [np.flatnonzero(c).astype(np.int32) for c in counts]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("lang"), pa.array(cells, pa.list_(pa.int32())), pa.array([c[i] for c, i in zip(counts, cells)], pa.list_(pa.int32()))], ["doc_id", "lang", "cells", "counts"])


def clusters(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Spherical k-means; seeds by farthest-first, so the result depends on the rows only."""
    centre = x.mean(axis=0)
    picked = [int(np.argmax(x @ centre))]
    while len(picked) < min(k, len(x)):
        picked.append(int(np.argmin((x @ x[picked].T).max(axis=1))))
    c = x[picked]
    for _ in range(rounds):
        own = (x @ c.T).argmax(axis=1)
        c = np.stack([x[own == j].mean(axis=0) if (own == j).any() else c[j] for j in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-9)
    return c


def fit(docs: DataFrame, k: int = 4, per_lang: int = 500, max_fit: int = 6_000, floor_share: float = 0.005) -> Model | None:
    """None where no row can be learned from.

    About ``per_lang`` rows a language and ``max_fit`` in all are fitted on, of every language
    some; which ones, and their order, depends on their ids and texts alone.
    """
    rows = training(docs).select("doc_id", "text", "lang").where(F.col("text").isNotNull())
    freq = np.zeros(SIZE + 1)
    for r in rows.select("text").mapInArrow(_frequencies, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        freq[r["bucket"]] = r["n"]
    sizes = rows.groupBy("lang").count().orderBy("lang").collect()
    if not sizes:
        return None
    idf = np.log((1 + freq[SIZE]) / (1 + freq[:SIZE])) + 1
    each = max(1, min(per_lang, max_fit // len(sizes)))
    share = F.element_at(F.create_map(*[F.lit(x) for r in sizes for x in (r["lang"], min(1.0, each / r["count"]))]), F.col("lang"))
    picked = rows.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(1_000_000)) < share * 1_000_000)
    got = picked.select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang").mapInArrow(_sparse, "doc_id long, lang string, cells array<int>, counts array<int>").toArrow()
    by: dict[str, list] = {}
    # Fit order must not depend on how rows arrived.
    for _, lang, cells, counts in sorted(zip(*(got[c].to_pylist() for c in ("doc_id", "lang", "cells", "counts"))), key=lambda r: (r[0] is None, r)):
        dense = np.zeros(SIZE, dtype=np.int32)
        dense[cells] = counts
        by.setdefault(lang, []).append(dense)
    langs, centroids, floors = [], [], []
    for lang in sorted(by):
        x = weighted(np.stack(by[lang]), idf)
        c = clusters(x, k)
        near = (x @ c.T).max(axis=1)
        langs += [lang] * len(c)
        centroids.append(c)
        floors += [float(np.quantile(near, floor_share))] * len(c)
    return Model(langs, np.concatenate(centroids), idf, np.array(floors))


def predict(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score and rejected of every row.

    lang_pred is 'und' with score 0 for null text, text without a letter, or an empty model. Each
    row is judged by its text alone, so rows that repeat an id, or have none, too; a null id is not
    held out. No rows: no rows. rejected marks texts farther from their nearest centroid than almost all of its own rows;
    their nearest language is still given.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, rows=ROWS):
            texts = batch.column("text").to_pylist()
            lang, score, far = ["und"] * len(texts), np.zeros(len(texts)), np.ones(len(texts), dtype=bool)
            if model is not None:
                # Rounded: the order of sums in a product may differ with the rows beside a text.
                sims = np.round(weighted(gram_counts(texts), model.idf) @ model.centroids.T, 9)
                best = sims.argmax(axis=1)
                for i, t in enumerate(texts):
                    if t and any(map(str.isalpha, t)):
                        lang[i] = model.langs[best[i]]
                        score[i] = min(1.0, max(0.0, float(sims[i, best[i]])))
                        far[i] = sims[i, best[i]] < model.floors[best[i]]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(lang, pa.string()), pa.array(score), pa.array(far)], ["doc_id", "held_out", "lang_pred", "score", "rejected"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double, rejected boolean")
