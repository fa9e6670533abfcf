"""SimHash near-dedup with pigeonhole blocks.

A fingerprint has 64 bits cut into five blocks; two fingerprints that differ in at most three
bits agree on at least two whole blocks, so the ten block pairs are join keys that miss no
link. Distinct fingerprints only are keyed. Rows of one key stream through a worker in key
order, where a breadth-first search by vectorised popcounts links them to a spanning tree (no
pairs leave a bucket). A key with too many fingerprints is keyed again by three of six
sub-blocks of its remaining bits, which is exact by the same argument; at most 20 bits are then
open, so no second key can have more than 2**20 fingerprints.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORDS, components, one_of_each, steps, stored, text_rows

LOWER = {c: c + 32 for c in range(65, 91)}
ALL = (1 << 64) - 1


def fingerprint_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    digest = xxhash.xxh64_intdigest
    for batch in steps(batches):
        hashes: list[int] = []
        counts = []
        for text in batch.column("text").to_pylist():
            words = WORDS.findall((text or "").translate(LOWER)) if text else []
            n = len(words)
            if n >= 3:
                hashes += [digest(f"{a} {b} {c}", 42) for a, b, c in zip(words, words[1:], words[2:])]
                counts.append(n - 2)
            elif n:
                hashes.append(digest(" ".join(words), 42))
                counts.append(1)
            else:
                counts.append(0)
        sizes = np.array(counts, dtype=np.int64)
        ends = np.cumsum(sizes)
        raw = np.array(hashes, dtype="<u8")
        prints = np.zeros(len(sizes), dtype="<u8")
        for i, (a, b) in enumerate(zip(ends - sizes, ends)):
            if b > a:
                ones = np.zeros(64, dtype=np.int64)
                for lo in range(a, b, 65_536):
                    part = raw[lo : min(b, lo + 65_536)]
                    ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
                prints[i : i + 1] = np.packbits(2 * ones > (b - a), bitorder="little").view("<u8")
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("sig"), pa.array(prints.view(np.int64))], ["doc_id", "sig", "fp"])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, sig, fp): word 3-shingle SimHash of whole texts, zero where there is no word; sig is a hash of the text."""
    return signed_texts(docs, id_col, text_col).mapInArrow(fingerprint_batches, "doc_id long, sig long, fp long")


def signed_texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return text_rows(docs, id_col, text_col).withColumn("sig", F.xxhash64(F.coalesce("text", F.lit(""))))


def least_row():
    """The row that stands for a group: the smallest id, none last; of equal ids the text of smallest hash."""
    return F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "sig"))


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def block_masks(width: int, parts: int, agree: int, within: int = ALL) -> list[int]:
    """Masks of every choice of ``agree`` among ``parts`` runs of the bits in ``within``."""
    bits = [b for b in range(width) if within >> b & 1]
    cuts = np.array_split(bits, parts)
    return [sum(1 << int(b) for i in chosen for b in cuts[i]) for chosen in combinations(range(parts), agree)]


def linker(max_bits: int, limit: int | None):
    """Worker function: sorted (key, part, fp) rows -> (kind, a, b); kind 0 link, kind 1 row of an over-full key."""

    def link(prints: np.ndarray) -> tuple[list[int], list[int]]:
        left, right, rest = [], [], prints
        while len(rest):
            queue, rest = [rest[0]], rest[1:]
            while queue and len(rest):
                seed = queue.pop()
                near = np.bitwise_count(rest ^ seed) <= max_bits
                if near.any():
                    found = rest[near]
                    left += [int(seed)] * len(found)
                    right += found.tolist()
                    queue += list(found)
                    rest = rest[~near]
        return left, right

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(kind, a, b):
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, dtype=np.int32)), pa.array(np.asarray(a, dtype=np.int64)), pa.array(np.asarray(b, dtype=np.int64))], ["kind", "a", "b"])

        key, held, size, over = None, [], 0, False

        def close(a, b):
            if not over and size > 1:
                x, y = link(np.concatenate(held))
                a += x
                b += y

        for batch in batches:
            if batch.num_rows == 0:
                continue
            keys, parts, prints = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("key", "part", "fp"))
            starts = np.flatnonzero(np.r_[True, (keys[1:] != keys[:-1]) | (parts[1:] != parts[:-1])])
            ends = np.r_[starts[1:], len(keys)]
            a: list[int] = []
            b: list[int] = []
            for s, e in zip(starts, ends):
                if (keys[s], parts[s]) != key:
                    close(a, b)
                    key, held, size, over = (keys[s], parts[s]), [], 0, False
                piece = prints[s:e]
                if not over:
                    held.append(piece)
                    size += e - s
                    if limit and size > limit:
                        over, piece, held = True, np.concatenate(held), []
                if over:
                    yield out(1, np.full(len(piece), parts[s]), piece)
            if a:
                yield out(0, a, b)
        a, b = [], []
        close(a, b)
        if a:
            yield out(0, a, b)

    return run


def links(prints: DataFrame, max_bits: int = 3, parts: int = 5, limit: int = 20_000) -> DataFrame:
    """Spanning links (a, b) of distinct fingerprints ``fp`` that differ in at most ``max_bits`` bits."""
    if parts <= max_bits:
        raise ValueError("more blocks than differing bits are needed")
    masks = block_masks(64, parts, parts - max_bits)
    fp = F.col("fp")

    def keyed(df: DataFrame, keys: list) -> DataFrame:
        return df.select("fp", F.posexplode(F.array(*keys)).alias("part", "key")).repartition("part", "key").sortWithinPartitions("part", "key", "fp")

    first = stored(keyed(prints, [fp.bitwiseAND(F.lit(signed(m))) for m in masks]).mapInArrow(linker(max_bits, limit), "kind int, a long, b long"), "links")
    found = first.where("kind = 0").select("a", "b")
    crowded = first.where("kind = 1").select(F.col("a").cast("int").alias("outer"), F.col("b").alias("fp"))
    if crowded.isEmpty():
        return found
    finer = [block_masks(64, 2 * max_bits, max_bits, ALL & ~m) for m in masks]
    table = F.array(*[F.array(*[F.lit(signed(m | n)) for n in rest]) for m, rest in zip(masks, finer)])
    again = crowded.select("fp", "outer", F.posexplode(F.element_at(table, F.col("outer") + 1)).alias("inner", "mask"))
    again = again.select("fp", (F.col("outer") * 1000 + F.col("inner")).alias("part"), F.col("fp").bitwiseAND(F.col("mask")).alias("key"))
    again = again.repartition("part", "key").sortWithinPartitions("part", "key", "fp").mapInArrow(linker(max_bits, None), "kind int, a long, b long")
    return found.unionByName(stored(again, "links").select("a", "b"))


def near_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = 3) -> DataFrame:
    """One row per document: doc_id, fingerprint (16 hex digits), component_id.

    component_id is the smallest doc_id reachable over links. Null and empty texts have
    fingerprint zero and link like any other. A null doc_id is never a component's id unless
    the component has no other. Equal fingerprints are one node, so copies cost nothing. Rows
    that repeat an id have their own fingerprints. No rows: no rows. Other columns are not read.
    """
    return near_rows(docs, id_col, text_col, max_bits).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def near_rows(docs: DataFrame, id_col: str, text_col: str, max_bits: int) -> DataFrame:
    """doc_id, sig, fp, component_id and the sig of the row that stands for the component."""
    rows = stored(fingerprints(docs, id_col, text_col), "prints")
    nodes = stored(rows.groupBy("fp").agg(least_row().alias("least")), "nodes")
    roots = components(links(nodes.select("fp"), max_bits))
    named = nodes.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    ids = named.groupBy("root").agg(F.min("least").alias("least"))
    of = named.select("fp", "root").join(ids, "root").select("fp", F.col("least.doc_id").alias("component_id"), F.col("least.sig").alias("component_sig"))
    return rows.join(of, "fp").select("doc_id", "sig", "fp", "component_id", "component_sig")


def near_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = 3) -> DataFrame:
    """One row of ``docs`` for each component, though ids or whole rows repeat; rows without an id stay."""
    return standing(docs, near_rows(docs, id_col, text_col, max_bits), id_col, text_col)


def standing(docs: DataFrame, found: DataFrame, id_col: str, text_col: str) -> DataFrame:
    kept = found.where("doc_id = component_id and sig = component_sig").groupBy("doc_id", "sig").agg(F.count("*").alias("n"))
    return one_of_each(docs, kept, id_col, text_col).unionByName(docs.where(F.col(id_col).isNull()))


#: Rows of a MinHash band and bands: a pair at Jaccard 0.8 shares no band once in 2 million times.
BAND_ROWS, BANDS = 6, 48


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word ``width``-shingles; a shorter text is one shingle."""
    words = WORDS.findall(text.translate(LOWER)) if text else []
    grams = {" ".join(words[k : k + width]) for k in range(max(1, len(words) - width + 1))} if words else ()
    return np.sort(np.fromiter((xxhash.xxh64_intdigest(g, 42) for g in grams), dtype="<u8", count=len(grams)))


def band_batches(width: int, keyed: bool):
    """Worker function: texts -> (doc_id, node, keys) or (doc_id, node, shingles); node is a digest of the shingle set."""
    draw = np.random.default_rng(42)
    factors, shifts = (draw.integers(0, 1 << 64, BAND_ROWS * BANDS, dtype=np.uint64) | np.uint64(1) for _ in range(2))
    mixers = draw.integers(0, 1 << 64, BAND_ROWS, dtype=np.uint64) | np.uint64(1)
    salts = draw.integers(0, 1 << 64, BANDS, dtype=np.uint64)

    def keys(found: np.ndarray) -> np.ndarray:
        least = np.full(len(factors), ALL, dtype=np.uint64)
        for lo in range(0, len(found), 4096):
            least = np.minimum(least, (found[lo : lo + 4096, None] * factors + shifts).min(axis=0))
        return ((least.reshape(BANDS, BAND_ROWS) >> np.uint64(7)) * mixers).sum(axis=1, dtype=np.uint64) ^ salts

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches):
            nodes, rest = [], []
            for text in batch.column("text").to_pylist():
                found = shingle_set(text, width)
                nodes.append(signed(xxhash.xxh64_intdigest(found.tobytes(), 7)) if len(found) else 0)
                rest.append((keys(found).view(np.int64) if len(found) else found.view(np.int64)) if keyed else found.tobytes())
            column = pa.array(rest, pa.list_(pa.int64())) if keyed else pa.array(rest, pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("sig"), pa.array(nodes, pa.int64()), column], ["doc_id", "sig", "node", "keys" if keyed else "shingles"])

    return run


def spanning(sets: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """Links (i, j) of ``sets`` at Jaccard ``similarity`` or more that span their connected groups; exact."""
    flat, owner = np.unique(np.concatenate(sets), return_inverse=True)[1], np.repeat(np.arange(len(sets)), [len(x) for x in sets])
    sizes, mark = np.bincount(owner, minlength=len(sets)), np.zeros(flat.max() + 1, dtype=bool)
    bounds = np.r_[0, np.cumsum(sizes)]
    at, left, out = flat, np.ones(len(sets), dtype=bool), []
    for first in range(len(sets)):
        if not left[first]:
            continue
        left[first], queue = False, [first]
        while queue and left.any():
            seed = queue.pop()
            mine = flat[bounds[seed] : bounds[seed + 1]]
            mark[mine] = True
            both = np.bincount(owner[mark[at]], minlength=len(sets))
            mark[mine] = False
            near = np.flatnonzero(left & (both >= similarity * (sizes + sizes[seed] - both) - 1e-9))
            if len(near):
                left[near] = False
                out += [(seed, int(j)) for j in near]
                queue += near.tolist()
                stay = left[owner]
                at, owner = at[stay], owner[stay]
    return out


def verifier(similarity: float):
    """Worker function: rows (root, node, shingles) in order of root -> spanning links (a, b) of nodes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        root, nodes, sets = None, [], []

        def close():
            found = spanning(sets, similarity) if len(sets) > 1 else []
            return pa.RecordBatch.from_arrays([pa.array([nodes[i] for i, _ in found], pa.int64()), pa.array([nodes[j] for _, j in found], pa.int64())], ["a", "b"])

        for batch in batches:
            for r, node, shingles in zip(*(batch.column(c).to_pylist() for c in ("root", "node", "shingles"))):
                if r != root:
                    yield close()
                    root, nodes, sets = r, [], []
                nodes.append(node)
                sets.append(np.frombuffer(shingles, dtype="<u8"))
        yield close()

    return run


def similar_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, similarity: float = 0.8) -> DataFrame:
    """(doc_id, component_id) of documents with an id: linked at exact Jaccard ``similarity`` of word shingles."""
    return similar_rows(docs, id_col, text_col, width, similarity).select("doc_id", "component_id")


def similar_rows(docs: DataFrame, id_col: str, text_col: str, width: int, similarity: float) -> DataFrame:
    """doc_id, sig, component_id and the sig of the row that stands for the component.

    MinHash bands give rough groups, linear in the documents; the shingle sets of a rough group
    meet in one worker, which compares them exactly. Equal sets are one node.
    """
    docs = docs.where(F.col(id_col).isNotNull())
    rows = stored(signed_texts(docs, id_col, text_col).mapInArrow(band_batches(width, True), "doc_id long, sig long, node long, keys array<long>"), "bands")
    nodes = stored(rows.groupBy("node").agg(least_row().alias("least"), F.first("keys").alias("keys")), "nodes")
    keyed = nodes.select("node", F.explode("keys").alias("key"))
    shared = keyed.groupBy("key").agg(F.min("node").alias("b"), F.max("node").alias("most")).where("b <> most")
    rough = stored(components(keyed.join(shared, "key").where("node <> b").select(F.col("node").alias("a"), "b")), "rough")
    # One text of each node is enough.
    members = nodes.join(rough.select("node"), "node", "left_semi").select("least.doc_id", "least.sig")
    texts = signed_texts(docs, id_col, text_col).join(members, ["doc_id", "sig"], "left_semi")
    sets = texts.mapInArrow(band_batches(width, False), "doc_id long, sig long, node long, shingles binary").dropDuplicates(["node"]).join(rough, "node").select("root", "node", "shingles")
    found = stored(sets.repartition("root").sortWithinPartitions("root").mapInArrow(verifier(similarity), "a long, b long"), "links")
    named = nodes.select("node", "least").join(components(found), "node", "left").withColumn("root", F.coalesce("root", "node"))
    ids = named.groupBy("root").agg(F.min("least").alias("least"))
    of = named.select("node", "root").join(ids, "root").select("node", F.col("least.doc_id").alias("component_id"), F.col("least.sig").alias("component_sig"))
    return rows.select("doc_id", "sig", "node").join(of, "node").select("doc_id", "sig", "component_id", "component_sig")


def similar_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, similarity: float = 0.8) -> DataFrame:
    """As ``near_dedup``, by exact Jaccard of word shingles."""
    return standing(docs, similar_rows(docs, id_col, text_col, width, similarity), id_col, text_col)
