"""Substring dedup by a log-structured index of window fingerprints.

The fingerprint of a 13-word window is a 64-bit hash, by which everything is sorted, and 32 bits
of an independent one, by which a match is verified. The index keeps what it has seen as immutable
runs: tables bucketed by ranges of the hash (cells), each cell one row with its sorted, distinct
fingerprints. A new batch is sorted and folded by slices of its texts, brought to its cells in one
exchange, and merge-joined with the history's run there; what is new becomes the next run. Before
the next batch comes, the two runs are compacted into one cell by cell, without an exchange.

Of a passage that many texts share, a slice sends only its own least document; the slice's other
copies are settled where they are. So no cell gets more than one entry a slice and window. Two
different windows agree in all 96 bits with a chance of about n * n / 2**97 among n windows.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_shuffles, shared_dir, steps, stored, text_rows

WINDOW = 13
#: Bytes of text that are sorted and folded together, and windows that a cell should hold, about.
SLICE, CELL_WINDOWS = 1_000_000, 1_000_000
ROUTED = "cell int, h binary, c binary, d binary, a binary, ids array<long>, sigs array<long>, starts array<int>"
MERGED = "cell int, h binary, c binary, part int, ids array<long>, sigs array<long>, starts array<int>"


class WordHash(dict):
    """Word -> 64-bit hash; fills itself and stays bounded."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


def words_of(text: str | None) -> list[bytes]:
    """Words as UTF-8: bytes split at exactly the six ASCII white-space characters."""
    return text.encode().split() if text else []


def rolled(codes: np.ndarray, width: int, factor: int) -> np.ndarray:
    """Polynomial hash of every run of ``width`` codes, mixed; modulo 2**64."""
    n = len(codes) - width + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    out = codes[:n].copy()
    for k in range(1, width):
        out *= np.uint64(factor)
        out += codes[k : k + n]
    out ^= out >> np.uint64(31)
    out *= np.uint64(0x9E3779B97F4A7C15)
    return out ^ (out >> np.uint64(29))


def fingerprints(texts: list[str | None], memo: WordHash) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, check, text, place) of every whole window of some texts."""
    words = list(map(words_of, texts))
    sizes = np.array([len(w) for w in words], dtype=np.int64)
    codes = np.fromiter((memo[w] for ws in words for w in ws), np.uint64, int(sizes.sum()))
    del words
    many = np.maximum(sizes - WINDOW + 1, 0)
    doc = np.repeat(np.arange(len(texts), dtype=np.int32), many)
    at = np.arange(len(doc)) - np.repeat(np.cumsum(many) - many, many)
    start = at + np.repeat(np.cumsum(sizes) - sizes, many)
    h = rolled(codes, WINDOW, 0xA24BAED4963EE407)[start]
    # The check rolls other numbers of the words, so that the two are independent.
    codes ^= codes >> np.uint64(29)
    codes *= np.uint64(0x94D049BB133111EB)
    return h, (rolled(codes, WINDOW, 0x9FB21C651E98DF25)[start] >> np.uint64(32)).astype(np.uint32), doc, at.astype(np.int32)


def packed(h: np.ndarray) -> bytes:
    """Sorted numbers as eight planes of bytes: the leading ones compress."""
    return np.ascontiguousarray(h.view(np.uint8).reshape(-1, 8).T).tobytes()


def unpacked(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, dtype=np.uint8).reshape(8, -1).T).view(np.uint64).ravel()


def ordered(h: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, first of each group of equal fingerprints in it)."""
    order = np.argsort(h, kind="stable")
    same = h[order[1:]] == h[order[:-1]]
    if (same & (c[order[1:]] != c[order[:-1]])).any():
        order = np.lexsort((c, h))
        same = (h[order[1:]] == h[order[:-1]]) & (c[order[1:]] == c[order[:-1]])
    return order, np.flatnonzero(np.r_[len(h) > 0, ~same]) if len(h) else np.zeros(0, dtype=np.int64)


def known(h: np.ndarray, c: np.ndarray, in_h: np.ndarray, in_c: np.ndarray) -> np.ndarray:
    """Which fingerprints are in the sorted ones of a run: found by hash, verified by check."""
    at = np.searchsorted(in_h, h)
    out, open_ = np.zeros(len(h), dtype=bool), np.arange(len(h))
    while len(open_):
        open_ = open_[at[open_] < len(in_h)]
        open_ = open_[in_h[at[open_]] == h[open_]]
        yes = in_c[at[open_]] == c[open_]
        out[open_[yes]] = True
        open_ = open_[~yes]
        at[open_] += 1
    return out


def by_text(doc: np.ndarray, sig: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, pa.ListArray]:
    """Places grouped by (doc, sig)."""
    order = np.lexsort((sig, doc))
    doc, sig, at = doc[order], sig[order], at[order]
    first = np.flatnonzero(np.r_[True, (doc[1:] != doc[:-1]) | (sig[1:] != sig[:-1])]) if len(doc) else np.zeros(0, dtype=np.int64)
    lists = pa.ListArray.from_arrays(pa.array(np.r_[first, len(doc)].astype(np.int32)), pa.array(at.astype(np.int32)))
    return doc[first], sig[first], lists


def router(labels: list[int]):
    """Worker function: texts -> rows of fingerprints for each cell, and what a slice settles by itself."""
    names = pa.schema([("cell", pa.int32()), *[(c, pa.binary()) for c in "hcda"], ("ids", pa.list_(pa.int64())), ("sigs", pa.list_(pa.int64())), ("starts", pa.list_(pa.int32()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo, cells, turn = WordHash(), len(labels), 0
        for batch in steps(batches, SLICE):
            ids, sigs = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("doc_id", "sig"))
            h, c, doc, at = fingerprints(batch.column("text").to_pylist(), memo)
            order, first = ordered(h, c)
            if not len(order):
                continue
            h, c, doc, at = h[order], c[order], doc[order], at[order]
            least = np.repeat(np.minimum.reduceat(ids[doc], first), np.diff(np.r_[first, len(h)]))
            copy = ids[doc] > least
            if copy.any():
                turn += 1
                settled = (labels[turn % cells], None, None, None, None, ids[doc[copy]], sigs[doc[copy]], at[copy])
                yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(settled, names.types)], schema=names)
            h, c, doc, at = h[~copy], c[~copy], doc[~copy], at[~copy]
            del order, first, least, copy
            cell = ((h >> np.uint64(32)) * np.uint64(cells) >> np.uint64(32)).astype(np.int64)
            cuts = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1], True])
            rows = []
            for lo, hi in zip(cuts.tolist(), cuts[1:].tolist()):
                texts, nth = np.unique(doc[lo:hi], return_inverse=True)
                rows.append((labels[cell[lo]], packed(h[lo:hi]), c[lo:hi].tobytes(), nth.astype(np.uint16).tobytes(), at[lo:hi].tobytes(), ids[texts], sigs[texts], None))
            del h, c, doc, at, cell
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), names.types)], schema=names)

    return run


def merger(parts: int):
    """Worker function: a cell's rows of a batch and its row of the history -> what is new, sorted, and the
    places that repeat, in one row for each of ``parts`` parts of the documents."""
    return lambda batch, run: _merge(batch, run, parts)


def _merge(batch: pa.Table, run: pa.Table, parts: int) -> pa.Table:
    cell = batch.column("cell")[0].as_py() if batch.num_rows else 0
    h, c, doc, sig, at = [], [], [], [], []
    out: list[pa.RecordBatch] = []
    names = pa.schema([("cell", pa.int32()), ("h", pa.binary()), ("c", pa.binary()), ("part", pa.int32()), ("ids", pa.list_(pa.int64())), ("sigs", pa.list_(pa.int64())), ("starts", pa.list_(pa.int32()))])
    found: list[tuple] = []

    for part in batch.to_batches():
        settled = part.filter(part.column("h").is_null())
        if settled.num_rows:
            found.append(tuple(settled.column(x).flatten().to_numpy() for x in ("ids", "sigs", "starts")))
        part = part.filter(part.column("h").is_valid())
        for raw, checks, nth, starts, ids, sigs in zip(*(part.column(x).to_pylist() for x in ("h", "c", "d", "a")), part.column("ids"), part.column("sigs")):
            d = np.frombuffer(nth, dtype=np.uint16)
            h.append(unpacked(raw))
            c.append(np.frombuffer(checks, dtype=np.uint32))
            doc.append(ids.values.to_numpy()[d])
            sig.append(sigs.values.to_numpy()[d])
            at.append(np.frombuffer(starts, dtype=np.int32))
    if h:
        h, c, doc, sig, at = map(np.concatenate, (h, c, doc, sig, at))
        order, first = ordered(h, c)
        h, c, doc, sig, at = h[order], c[order], doc[order], sig[order], at[order]
        in_h, in_c = (unpacked(run.column("h")[0].as_py()), np.frombuffer(run.column("c")[0].as_py(), dtype=np.uint32)) if run.num_rows else (h[:0], c[:0])
        old = known(h[first], c[first], in_h, in_c)
        many = np.diff(np.r_[first, len(h)])
        again = np.repeat(old, many) | (doc > np.repeat(np.minimum.reduceat(doc, first), many))
        found.append((doc[again], sig[again], at[again]))
        new = first[~old]
        out.append(pa.RecordBatch.from_arrays([pa.array([cell], pa.int32()), pa.array([packed(h[new])]), pa.array([c[new].tobytes()]), *(pa.nulls(1, t) for t in names.types[3:])], schema=names))
    if found:
        doc, sig, at = map(np.concatenate, zip(*found))
        part = doc % parts
        order = np.argsort(part, kind="stable")
        cuts = np.searchsorted(part[order], np.arange(parts + 1)).tolist()
        rows = [(cell, None, None, p, *(x[order[lo:hi]] for x in (doc, sig, at))) for p, (lo, hi) in enumerate(zip(cuts, cuts[1:])) if hi > lo]
        if rows:
            out.append(pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), names.types)], schema=names))
    pa.default_memory_pool().release_unused()
    return pa.Table.from_batches(out, names)


def _gather(part: pa.Table) -> pa.Table:
    """All cells' places of a part of the documents -> one row for each document."""
    doc, sig, lists = by_text(*(np.concatenate([x.flatten().to_numpy() for x in part.column(c).chunks]) for c in ("ids", "sigs", "starts")))
    return pa.table({"doc_id": pa.array(doc), "sig": pa.array(sig), "starts": lists})


def _compacted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows with the cell's fingerprints in two runs, which have none in common -> one row."""
    for batch in batches:
        for i in range(batch.num_rows):
            cell, h, c, h2, c2 = (column[i].as_py() for column in batch.columns)
            if h and h2:
                x, y = np.concatenate([unpacked(h), unpacked(h2)]), np.frombuffer(c + c2, dtype=np.uint32)
                order = np.argsort(x, kind="stable")
                h, c = packed(x[order]), y[order].tobytes()
            yield pa.RecordBatch.from_arrays([pa.array([cell], pa.int32()), pa.array([h or h2], pa.binary()), pa.array([c or c2], pa.binary())], ["cell", "h", "c"])


def _kept(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in steps(batches, 300_000):
        out = []
        for text, starts in zip(batch.column("text").to_pylist(), batch.column("starts")):
            words = words_of(text)
            n = len(words)
            if starts.is_valid:
                drop = np.zeros(n + 1, dtype=np.int32)
                at = starts.values.to_numpy()
                np.add.at(drop, at, 1)
                np.add.at(drop, at + WINDOW, -1)
                covered = np.cumsum(drop[:n]) > 0
                words = [w for w, c in zip(words, covered.tolist()) if not c]
            out.append((n, n - len(words), hashlib.sha256(b" ".join(words)).hexdigest()))
        n, gone, sha = zip(*out)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha)], ["doc_id", "n_words", "n_removed", "kept_sha256"])


def signed_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, sig, text: a row is named by its id and a hash of its text, so that repeated ids stay apart."""
    return text_rows(docs, id_col, text_col).select("doc_id", F.xxhash64("text").alias("sig"), "text")


class WindowIndex:
    """Runs of (cell, h, c); ``add`` takes batches of ``signed_rows`` in rising doc_id order.

    ``text_bytes`` is about the text that the index will see; it decides how many cells there are,
    not what is found. Rows with a null doc_id are not indexed (nothing is smaller than an unknown
    id) and lose no word. Two runs are compacted into one before the next batch comes.
    """

    def __init__(self, spark: SparkSession, text_bytes: int = 0):
        self.spark = spark
        self.buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
        #: Parts of a batch's documents whose places meet in one task; a part holds about as much as a cell.
        each = 1 + int(text_bytes) // 6 // CELL_WINDOWS // self.buckets
        self.parts = self.buckets * each
        # Cell labels that hash to every bucket equally often.
        tried = spark.range(64 * each * self.buckets).select(F.col("id").cast("int").alias("cell"))
        rank = F.pmod(F.hash("cell"), F.lit(self.buckets))
        found = tried.groupBy(rank.alias("bucket")).agg(F.slice(F.array_sort(F.collect_list("cell")), 1, each).alias("cells")).collect()
        self.labels = [c for r in found for c in r["cells"]]
        self.runs: list[str] = []

    def _write(self, rows: DataFrame) -> str:
        """Rows come in their buckets already; the write sorts each bucket by cell."""
        name = f"run_{uuid.uuid4().hex}"
        rows.write.bucketBy(self.buckets, "cell").sortBy("cell").option("path", f"{shared_dir(self.spark)}/{name}").saveAsTable(name)
        return name

    def _drop(self, name: str) -> None:
        self.spark.sql(f"DROP TABLE {name}")
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{shared_dir(self.spark)}/{name}")
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)

    def _run(self, name: str) -> DataFrame:
        return self.spark.table(name).where("h is not null").select("cell", "h", "c")

    def close(self) -> None:
        while self.runs:
            self._drop(self.runs.pop())

    def compact(self) -> None:
        """Merge all runs into one, cell by cell."""
        while len(self.runs) > 1:
            a, b = (self._run(name).alias(x) for name, x in zip(self.runs[:2], "ab"))
            both = a.join(b, F.col("a.cell") == F.col("b.cell"), "full_outer")
            both = both.select(F.coalesce("a.cell", "b.cell").alias("cell"), F.col("a.h").alias("h"), F.col("a.c").alias("c"), F.col("b.h").alias("h2"), F.col("b.c").alias("c2"))
            merged = self._write(both.mapInArrow(_compacted, "cell int, h binary, c binary"))
            old, self.runs = self.runs[:2], [merged, *self.runs[2:]]
            for name in old:
                self._drop(name)

    def add(self, batch: DataFrame, history: DataFrame | None = None) -> DataFrame:
        """Index ``batch``; rows (doc_id, sig, starts) of its windows that begin in a smaller doc_id too.

        The runs hold all that is needed of earlier batches: ``history`` is not read.
        """
        self.compact()
        sent = (batch if "sig" in batch.columns else signed_rows(batch)).where("doc_id is not null").select("doc_id", "sig", "text").mapInArrow(router(self.labels), ROUTED)
        history = self._run(self.runs[0]) if self.runs else self.spark.createDataFrame([], "cell int, h binary, c binary")
        mine = self._write(sent.groupBy("cell").cogroup(history.groupBy("cell")).applyInArrow(merger(self.parts), MERGED))
        free_shuffles(self.spark)
        found = self.spark.table(mine).where("part is not null").select("part", "ids", "sigs", "starts")
        found = stored(found.groupBy("part").applyInArrow(_gather, "doc_id long, sig long, starts array<int>"), "repeats")
        self.runs.append(mine)
        return found


def removed_words(docs: DataFrame, batches: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row, added to an index in ``batches`` batches.

    Null and empty texts have no words; texts of fewer than 13 words lose none. Rows that repeat
    a doc_id are one document to the rule "smaller doc_id": they do not remove each other's words,
    whether their texts differ or not, and each row is judged by its own text. Rows without a
    doc_id lose no word and remove none. No rows: no rows. Other columns are not read.
    """
    rows = signed_rows(docs, id_col, text_col)
    low, high, size = rows.agg(F.min("doc_id"), F.max("doc_id"), F.sum(F.octet_length("text"))).first()
    index = WindowIndex(docs.sparkSession, size or 0)
    found = None
    if low is not None:
        cuts = [low + (high - low + 1) * i // batches for i in range(batches)] + [high + 1]
        for a, z in zip(cuts, cuts[1:]):
            part = index.add(rows.where((F.col("doc_id") >= a) & (F.col("doc_id") < z)))
            found = part if found is None else found.unionByName(part)
        index.close()
    joined = rows.join(found, ["doc_id", "sig"], "left") if found is not None else rows.withColumn("starts", F.lit(None).cast("array<int>"))
    return joined.select("doc_id", "text", "starts").mapInArrow(_kept, "doc_id long, n_words long, n_removed long, kept_sha256 string")
