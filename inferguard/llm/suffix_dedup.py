"""Suffix-array dedup: repeated 200-byte strings by interval expansion on a Burrows-Wheeler transform.

Anchors bring what can match together: of the 64-byte grams of a 200-byte string the one of
least hash (leftmost of equals) is a function of the string alone. Only anchors that occur
twice go on, each with the bytes of the strings it stands for, its context. Copies of a context
are counted and need no bytes. A worker then takes whole anchor groups, sorts the suffixes of
their different contexts, and extends intervals of the transform backwards, breadth first, so that
common prefix lengths come up in rising order; it stops at 200, and what is still joined is a
repeat. A group with more bytes than a worker should hold is dealt out again by anchors of another
hash, of which an equal string again has just one, and expanded in those parts.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, free_shuffles, steps, stored, text_rows

LENGTH, GRAM = 200, 64
#: Bytes of contexts that a worker expands at once, and of a group that is not dealt out again.
BLOCK, GROUP = 1_500_000, 3_000_000
#: Times that a group is dealt out again at most; what is larger even then is expanded as it is.
DEPTH = 8
#: A key with more than one in so many of a table's rows is hot: there are fewer of them than this, and they are broadcast.
HOT = 1_000


def sliding(x: np.ndarray, width: int, pick) -> np.ndarray:
    """pick (np.minimum or np.maximum) over every run of ``width``, by doubling."""
    span = 1
    while span * 2 <= width:
        x = pick(x[:-span], x[span:])
        span *= 2
    return pick(x[: len(x) - (width - span)], x[width - span :]) if width > span else x


def gram_hashes(data: np.ndarray, width: int = GRAM, depth: int = 0) -> np.ndarray:
    """Mixed hash of every run of ``width`` bytes: runs of doubling length are combined. Each depth has its own."""
    h = data.astype(np.uint64) + np.uint64(1 + 1_000_003 * depth)
    span, factor = 1, 0x9E3779B97F4A7C15
    while span < width:
        h = h[:-span] * np.uint64(factor) + h[span:]
        h ^= h >> np.uint64(32)
        span *= 2
        factor = (factor * 0xD1342543DE82EF95 + 1 | 1) % (1 << 64)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(31))


def anchors_of(data: np.ndarray, length: int = LENGTH, gram: int = GRAM, depth: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, first start, starts) of each anchor of one text: it stands for that run of window starts."""
    if len(data) < length:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    h = gram_hashes(data, gram, depth)
    least = sliding(h, length - gram + 1, np.minimum)
    # A new anchor begins where the minimum changes, or where its leftmost place leaves the window.
    places = _places(h, least, length - gram + 1)
    begin = _leftmost(h, least, places, length - gram + 1)
    cut = np.flatnonzero(np.r_[True, begin[1:] != begin[:-1]])
    return least[cut].view(np.int64), cut, np.diff(np.r_[cut, len(least)])


def _places(h: np.ndarray, least: np.ndarray, width: int) -> np.ndarray:
    top = np.uint64(0)
    padded = np.concatenate([np.full(width - 1, top), least, np.full(width - 1, top)])
    return np.flatnonzero(sliding(padded, width, np.maximum)[: len(h)] == h)


def _leftmost(h: np.ndarray, least: np.ndarray, places: np.ndarray, width: int) -> np.ndarray:
    """For every window start the leftmost place that holds the window's minimum."""
    starts = np.arange(len(least))
    k = np.searchsorted(places, starts)
    at = places[np.minimum(k, len(places) - 1)]
    wrong = h[at] != least
    while wrong.any():
        k[wrong] += 1
        at = places[np.minimum(k, len(places) - 1)]
        wrong = h[at] != least
    return at


def suffix_order(codes: np.ndarray, depth: int) -> np.ndarray:
    """Positions sorted by their next ``depth`` codes at least (prefix doubling; codes are under 512).

    The first sort takes seven codes at once. How ties beyond the depth fall doesn't matter: the
    intervals of strings up to the depth are the same.
    """
    n, span = len(codes), 7
    padded = np.concatenate([codes.astype(np.int64), np.zeros(span, dtype=np.int64)])
    key = padded[:n].copy()
    for k in range(1, span):
        key = key * 512 + padded[k : k + n]
    while True:
        order = np.argsort(key)
        along = key[order]
        steps_up = np.r_[0, np.cumsum(along[1:] != along[:-1])]
        rank = np.empty(n, dtype=np.int64)
        rank[order] = steps_up
        if span >= depth or (n and steps_up[-1] == n - 1):
            return order
        key = rank * (int(steps_up[-1]) + 2)
        key[: max(0, n - span)] += rank[span:] + 1
        span *= 2


def repeated_starts(contexts: list[bytes], length: int = LENGTH) -> list[np.ndarray]:
    """For each context the starts whose ``length`` bytes begin anywhere else in the contexts too.

    Breadth-first backward extension: an interval of the sorted suffixes that share a string w
    splits by preceding byte into the intervals of the strings cw. Every right end is settled at
    the first length that reaches it, so each is extended once; ends that are not settled below
    ``length`` separate suffixes with that much in common.
    """
    sizes = np.array([len(c) for c in contexts], dtype=np.int64)
    data = np.frombuffer(b"\x00".join([b"", *contexts, b""]), dtype=np.uint8)
    codes = data.astype(np.int64) + 1
    first = 1 + np.cumsum(sizes + 1) - (sizes + 1)
    codes[np.r_[0, first + sizes]] = 0  # ends of contexts; a zero byte of a text is code 1
    n = len(codes)
    order = suffix_order(codes, length + 1)
    before = codes[order - 1].astype(np.int16)  # of position 0, the last end
    counts = np.bincount(codes, minlength=258)
    follow = np.empty(n, dtype=np.int64)  # where the suffix one longer to the left stands
    by = np.argsort(before, kind="stable")
    follow[by] = np.arange(n)
    settled = np.zeros(n + 1, dtype=bool)
    settled[0] = True
    edges = np.r_[0, np.cumsum(counts)]
    lo, hi = edges[1:-1][counts[1:] > 0], edges[2:][counts[1:] > 0]
    settled[edges] = True
    for _ in range(1, length):
        if not len(lo):
            break
        one = hi - lo == 1
        alone = lo[one]
        alone = alone[before[alone] > 0]
        new_lo, new_hi = [follow[alone]], [follow[alone] + 1]
        lo, hi = lo[~one], hi[~one]
        if len(lo):
            width = hi - lo
            offset = np.cumsum(width) - width
            at = np.arange(int(width.sum())) + np.repeat(lo - offset, width)
            key = np.repeat(np.arange(len(lo)), width) * 258 + before[at]
            rank = np.argsort(key, kind="stable")
            head = np.flatnonzero(np.r_[True, np.diff(key[rank]) > 0])
            many = np.diff(np.r_[head, len(rank)])
            real = key[rank[head]] % 258 > 0
            left = follow[at[rank[head]]][real]
            new_lo.append(left)
            new_hi.append(left + many[real])
        lo, hi = np.concatenate(new_lo), np.concatenate(new_hi)
        fresh = ~settled[hi]
        lo, hi = lo[fresh], hi[fresh]
        hi, where = np.unique(hi, return_index=True)
        lo = lo[where]
        settled[hi] = True
    context = np.repeat(np.arange(len(contexts)), sizes)
    inside = np.arange(int(sizes.sum())) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    room = np.zeros(n, dtype=bool)
    room[first[context] + inside] = inside + length <= sizes[context]
    roomy = room[order]
    joined = ~settled[1:n] & roomy[1:] & roomy[:-1]
    twice = np.zeros(n, dtype=bool)
    twice[order[1:][joined]] = True
    twice[order[:-1][joined]] = True
    return [np.flatnonzero(twice[f : f + s]) for f, s in zip(first, sizes)]


def runs_of(starts: np.ndarray) -> list[int]:
    """[a, b, a, b, ...]: half-open runs of rising numbers."""
    if not len(starts):
        return []
    cut = np.flatnonzero(np.diff(starts) > 1)
    return np.stack([np.r_[starts[0], starts[cut + 1]], np.r_[starts[cut], starts[-1]] + 1], axis=1).ravel().tolist()


def _raw(text: str | bytes | None) -> bytes:
    return text.encode() if isinstance(text, str) else text or b""


def _anchor_rows(depth: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches):
            got = [anchors_of(np.frombuffer(_raw(t), dtype=np.uint8), depth=depth)[0] for t in batch.column("text").to_pylist()]
            names = [np.repeat(batch.column(c).to_numpy(zero_copy_only=False), [len(g) for g in got]) for c in ("row", "sig")]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(got)), *map(pa.array, names)], ["anchor", "row", "sig"])

    return run


def _contexts(depth: int):
    names = [("anchor", pa.int64()), ("same", pa.int64()), ("row", pa.int64()), ("sig", pa.int64()), ("at", pa.int32()), ("n", pa.int32()), ("context", pa.binary())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sent: set[tuple[int, int]] = set()  # contexts that this task has given already; their copies go without bytes
        for batch in steps(batches, 400_000):
            if len(sent) > 300_000:
                sent.clear()
            rows: list[tuple] = []
            for row, sig, text, wanted in zip(*(batch.column(c).to_pylist() for c in ("row", "sig", "text", "anchors"))):
                raw = _raw(text)
                keys, first, many = anchors_of(np.frombuffer(raw, dtype=np.uint8), depth=depth)
                hit = np.isin(keys, np.array(wanted, dtype=np.int64))
                for k, a, n in zip(keys[hit].tolist(), first[hit].tolist(), many[hit].tolist()):
                    piece = raw[a : a + n + LENGTH - 1]
                    same = xxhash.xxh3_64_intdigest(piece) - (1 << 63)
                    rows.append((k, same, row, sig, a, n, None if (k, same) in sent else piece))
                    sent.add((k, same))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(zip(*rows), names)], [x for x, _ in names])

    return run


def _expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted (anchor, same, context) rows -> (anchor, same, runs) of starts that repeat in another context or place."""
    held: list[tuple] = []
    size = 0

    def flush(rows):
        # A context that is alone in its group has only its own copies to match: a string twice in a text has two anchors.
        alone = [(i == 0 or rows[i - 1][0] != r[0]) and (i + 1 == len(rows) or rows[i + 1][0] != r[0]) for i, r in enumerate(rows)]
        shared = [r for r, x in zip(rows, alone) if not x]
        found = repeated_starts([r[2] for r in shared]) if shared else []
        got = [(r[0], r[1], runs_of(starts)) for r, starts in zip(shared, found) if len(starts)]
        return pa.RecordBatch.from_arrays([pa.array([r[0] for r in got], pa.int64()), pa.array([r[1] for r in got], pa.int64()), pa.array([r[2] for r in got], pa.list_(pa.int32()))], ["anchor", "same", "runs"])

    for batch in batches:
        for row in zip(*(batch.column(c).to_pylist() for c in ("anchor", "same", "context"))):
            if held and row[:2] == held[-1][:2]:
                continue  # another task sent these bytes too
            if size > BLOCK and row[0] != held[-1][0]:
                yield flush(held)
                held, size = [], 0
            held.append(row)
            size += len(row[2])
    if held:
        yield flush(held)


def _removed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in steps(batches):
        out = []
        for text, places in zip(batch.column("text").to_pylist(), batch.column("places").to_pylist()):
            raw = (text or "").encode()
            n, spans, kept = len(raw), 0, raw
            if places:
                begin, end = [], []
                for p in places:
                    at, runs = p["at"], p["runs"]
                    begin += [at + x for x in runs[::2]]
                    end += [at + x + LENGTH - 1 for x in runs[1::2]]
                ends = np.bincount(begin, minlength=n + 1) - np.bincount(end, minlength=n + 1)
                gone = np.cumsum(ends[:n]) > 0
                spans = int(np.count_nonzero(np.diff(np.r_[False, gone].astype(np.int8)) == 1))
                kept = np.frombuffer(raw, dtype=np.uint8)[~gone].tobytes()
            out.append((n, n - len(kept), spans, hashlib.sha256(kept).hexdigest()))
        n, gone, spans, sha = zip(*out)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(spans, pa.int64()), pa.array(sha)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _hot(counts: DataFrame, n: str) -> tuple[DataFrame, DataFrame]:
    """(counts of the hot keys, fewer than HOT; the others)."""
    total = counts.agg(F.sum(n)).first()[0] or 0
    return counts.where(F.col(n) * HOT > total), counts.where(F.col(n) * HOT <= total)


def repeats(rows: DataFrame, group_limit: int = GROUP, depth: int = 0) -> DataFrame:
    """(row, sig, places): for rows (row, sig, text) the repeated window starts as (at, runs) pieces.

    Texts are strings or bytes; a row is named by ``row`` and ``sig``, and rows of one name are copies.
    Without a ``sig``, ``row`` alone names it.
    """
    spark = rows.sparkSession
    rows = rows if "sig" in rows.columns else rows.withColumn("sig", F.lit(0).cast("long"))
    seen = stored(rows.mapInArrow(_anchor_rows(depth), "anchor long, row long, sig long"), "anchors")
    # Counted by partial sums; rows of a hot anchor are found where they are, the others meet their count by anchor.
    twice = stored(seen.groupBy("anchor").agg(F.count("*").alias("n")).where("n > 1"), "twice")
    hot, cold = _hot(twice, "n")
    hot = F.broadcast(hot.select("anchor"))
    shared = seen.join(hot, "anchor", "left_semi").unionByName(seen.join(hot, "anchor", "left_anti").join(cold.select("anchor"), "anchor", "left_semi"))
    wanted = shared.groupBy("row", "sig").agg(F.collect_set("anchor").alias("anchors"))
    contexts = rows.join(wanted, ["row", "sig"]).select("row", "sig", "text", "anchors")
    contexts = stored(contexts.mapInArrow(_contexts(depth), "anchor long, same long, row long, sig long, at int, n int, context binary"), "contexts")
    discard(seen)
    discard(twice)
    free_shuffles(spark)
    counts = stored(contexts.groupBy("anchor", "same").agg(F.count("*").alias("copies"), F.max("n").alias("n")), "copies")
    copied = counts.where("copies > 1").select("anchor", "same", F.array(F.lit(0), F.col("n")).alias("runs"))
    bytes_of = contexts.where("context is not null").select("anchor", "same", "context")
    large = stored(counts.groupBy("anchor").agg(F.sum(F.col("n") + LENGTH - 1).alias("size")).where(F.col("size") > group_limit).select("anchor"), "large")
    again = None
    if depth < DEPTH and not large.isEmpty():
        inner = bytes_of.join(large, "anchor", "left_semi").dropDuplicates(["anchor", "same"])
        again = repeats(inner.select(F.col("anchor").alias("row"), F.col("same").alias("sig"), F.col("context").alias("text")), group_limit, depth + 1)
        moved = F.flatten(F.transform("places", lambda p: F.transform(p["runs"], lambda x: x + p["at"])))
        copied = copied.unionByName(again.select(F.col("row").alias("anchor"), F.col("sig").alias("same"), moved.alias("runs")))
        bytes_of = bytes_of.join(large, "anchor", "left_anti")
    found = bytes_of.repartition("anchor").sortWithinPartitions("anchor", "same").mapInArrow(_expand, "anchor long, same long, runs array<int>")
    found = stored(found.unionByName(copied), "repeats")
    free_shuffles(spark)
    # Of a context with copies every start repeats, so a hot one needs no more than its length.
    where = contexts.select("anchor", "same", "row", "sig", "at")
    hot = F.broadcast(_hot(counts, "copies")[0].where("copies > 1").select("anchor", "same", F.array(F.lit(0), F.col("n")).alias("runs")))
    cold = where.join(hot, ["anchor", "same"], "left_anti").join(found, ["anchor", "same"])
    places = cold.unionByName(where.join(hot, ["anchor", "same"]))
    out = stored(places.groupBy("row", "sig").agg(F.collect_list(F.struct("at", "runs")).alias("places")), "places")
    for done in (contexts, counts, large, found, *([again] if again is not None else [])):
        discard(done)
    free_shuffles(spark)
    return out


def removed_bytes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row.

    Null counts as empty; a text of fewer than 200 bytes loses nothing. Every copy of a repeated
    200-byte string goes, the first included. Each row is a text of its own: rows that repeat an id
    are judged by their own texts, a row that repeats both id and text is one more copy, and rows
    without an id count too. No rows: no rows. Other columns are not read.
    """
    rows = text_rows(docs, id_col, text_col).select("doc_id", "text", F.xxhash64("text").alias("sig")).withColumn("row", F.coalesce("doc_id", F.lit(-(2**62))))
    joined = rows.join(repeats(rows.select("row", "sig", "text")), ["row", "sig"], "left")
    return joined.select("doc_id", "text", "places").mapInArrow(_removed, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
