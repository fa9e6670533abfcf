"""Edit-aware token counts: a segment tree over leaves of pre-tokens for each document.

A leaf is a run of whole pre-tokens, cut before a single space between two other characters,
where a pre-token always begins, so a document's count is the sum of its leaves' counts. Trees are
kept as a table, one row a document with its leaves and their token counts. Edits are applied to
that table: an edit re-encodes the leaves it touches and one leaf of context on either side, then
updates sums on the way to the root. Nothing else is encoded again, and the result is a table of
trees for the next edits.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import steps, stored, text_rows

CUT = re.compile(r"(?<=\S) (?=\S)")
#: Characters of a leaf, about; a stretch without a safe cut stays whole.
LEAF = 160
#: Fixed value: the public pattern that goes with the rank files.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def leaves_of(text: str, size: int = LEAF) -> list[str]:
    out, at = [], 0
    while len(text) - at > size:
        m = CUT.search(text, at + size)
        if m is None:
            break
        out.append(text[at : m.start()])
        at = m.start()
    return [*out, text[at:]]


def spread(text: str, slots: int) -> list[str]:
    """``text`` in exactly ``slots`` leaves, evenly as safe cuts allow; some may be empty."""
    out, at = [], 0
    for left in range(slots, 1, -1):
        m = CUT.search(text, at + max(1, (len(text) - at) // left)) if at < len(text) else None
        end = m.start() if m else len(text)
        out.append(text[at:end])
        at = end
    return [*out, text[at:]]


class TokenTree:
    """Sums of characters and tokens over a document's leaves."""

    def __init__(self, text: str, count):
        self.count, self.encoded = count, 0
        leaves = leaves_of(text)
        self._plant(leaves, [self._tokens(x) for x in leaves])
        self.encoded = 0

    @classmethod
    def kept(cls, leaves: list[str], tokens: list[int], count) -> "TokenTree":
        """The tree of leaves that were encoded before."""
        tree = cls.__new__(cls)
        tree.count, tree.encoded = count, 0
        tree._plant(leaves or [""], tokens or [0])
        return tree

    def leaf_tokens(self) -> list[int]:
        return self.tokens[self.width : self.width + len(self.leaves)]

    def _plant(self, leaves: list[str], tokens: list[int]) -> None:
        self.leaves = leaves
        self.width = 1 << max(0, len(leaves) - 1).bit_length()
        self.chars, self.tokens = [0] * (2 * self.width), [0] * (2 * self.width)
        for i, (leaf, n) in enumerate(zip(leaves, tokens)):
            self.chars[self.width + i], self.tokens[self.width + i] = len(leaf), n
        for i in range(self.width - 1, 0, -1):
            self.chars[i] = self.chars[2 * i] + self.chars[2 * i + 1]
            self.tokens[i] = self.tokens[2 * i] + self.tokens[2 * i + 1]

    def _tokens(self, leaf: str) -> int:
        self.encoded += len(leaf)
        return self.count(leaf) if leaf else 0

    @property
    def total(self) -> int:
        return self.tokens[1]

    @property
    def length(self) -> int:
        return self.chars[1]

    def text(self) -> str:
        return "".join(self.leaves)

    def find(self, at: int) -> tuple[int, int]:
        """(leaf, offset in it) of a character position; the end belongs to the last leaf with characters."""
        i = 1
        while i < self.width:
            i *= 2
            if at >= self.chars[i] and self.chars[i + 1] > 0:
                at -= self.chars[i]
                i += 1
        return i - self.width, at

    def edit(self, at: int, cut: int, put: str) -> None:
        """Replace ``cut`` characters from ``at`` by ``put``; positions beyond the text mean its end."""
        at = min(max(at, 0), self.length)
        cut = min(max(cut, 0), self.length - at)
        first, inner = self.find(at)
        last, _ = self.find(at + cut) if cut else (first, 0)
        lo, hi = first, min(last, len(self.leaves) - 1)
        # Context: the nearest leaf with characters on either side.
        lo -= 1
        while lo > 0 and not self.leaves[lo]:
            lo -= 1
        hi += 1
        while hi < len(self.leaves) - 1 and not self.leaves[hi]:
            hi += 1
        lo, hi = max(lo, 0), min(hi, len(self.leaves) - 1)
        inner += sum(map(len, self.leaves[lo:first]))
        region = "".join(self.leaves[lo : hi + 1])
        region = region[:inner] + put + region[inner + cut :]
        if len(region) > 4 * LEAF * (hi - lo + 1):
            # The region outgrew its slots: a wider tree, in which the other leaves keep their counts.
            known, fresh = self.tokens[self.width : self.width + len(self.leaves)], leaves_of(region)
            self._plant([*self.leaves[:lo], *fresh, *self.leaves[hi + 1 :]], [*known[:lo], *map(self._tokens, fresh), *known[hi + 1 :]])
            return
        for i, leaf in zip(range(lo, hi + 1), spread(region, hi - lo + 1)):
            self.leaves[i] = leaf
            self._set(self.width + i, len(leaf), self._tokens(leaf))

    def _set(self, i: int, chars: int, tokens: int) -> None:
        more, extra = chars - self.chars[i], tokens - self.tokens[i]
        while i:
            self.chars[i] += more
            self.tokens[i] += extra
            i //= 2


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def encoding(ranks: dict[bytes, int]):
    import tiktoken

    return tiktoken.Encoding("by-rank", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})


def sample_script(length: Column) -> Column:
    """Three edits that any text of ``length`` characters can take: a cut at a third, a changed middle, an added end."""
    n = F.coalesce(length, F.lit(0))
    edit = lambda at, cut, put: F.struct(at.cast("int").alias("at"), F.lit(cut).alias("cut"), F.lit(put).alias("put"))
    return F.array(edit(n / 3, 17, ""), edit(n / 2, 3, " re-written 42 "), edit(n + 100, 0, "\nThe end."))


TREES = "doc_id long, n_chars int, leaves array<string>, tokens array<int>"


def plant(docs: DataFrame, ranks: dict[bytes, int], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The trees of ``docs``, one row each: doc_id, n_chars, leaves, tokens (of each leaf).

    Null text counts as empty: one empty leaf. Rows that repeat an id, or have none, have trees of
    their own. No rows: no rows. Other columns are not read.
    """
    shared = docs.sparkSession.sparkContext.broadcast(ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoding(shared.value).encode_ordinary
        for batch in steps(batches):
            leaves = [leaves_of(t or "") for t in batch.column("text").to_pylist()]
            tokens = [[len(encode(x)) if x else 0 for x in ls] for ls in leaves]
            chars = pa.array([sum(map(len, ls)) for ls in leaves], pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), chars, pa.array(leaves, pa.list_(pa.string())), pa.array(tokens, pa.list_(pa.int32()))], ["doc_id", "n_chars", "leaves", "tokens"])

    return text_rows(docs, id_col, text_col).mapInArrow(run, TREES)


def edit_trees(trees: DataFrame, edits: Column, ranks: dict[bytes, int]) -> DataFrame:
    """The trees after ``edits``, with n_tokens_before, n_tokens and n_reencoded_chars.

    ``edits`` is an array of (at, cut, put) over the columns of ``trees``, applied in order; null
    entries and null arrays change nothing, and then nothing is encoded.
    """
    shared = trees.sparkSession.sparkContext.broadcast(ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoding(shared.value).encode_ordinary
        count = lambda s: len(encode(s))
        for whole in batches:
            for lo in range(0, whole.num_rows, 256):
                batch = whole.slice(lo, 256)
                out = []
                for leaves, tokens, script in zip(*(batch.column(c).to_pylist() for c in ("leaves", "tokens", "edits"))):
                    tree = TokenTree.kept(leaves, tokens, count)
                    before = tree.total
                    for e in script or []:
                        if e is not None:
                            tree.edit(e["at"] or 0, e["cut"] or 0, e["put"] or "")
                    out.append((tree.length, tree.leaves, tree.leaf_tokens(), before, tree.total, tree.encoded))
                types = (pa.int32(), pa.list_(pa.string()), pa.list_(pa.int32()), pa.int64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, t) for c, t in zip(zip(*out), types))], ["doc_id", "n_chars", "leaves", "tokens", "n_tokens_before", "n_tokens", "n_reencoded_chars"])

    return trees.select("doc_id", "leaves", "tokens", edits.alias("edits")).mapInArrow(run, f"{TREES}, n_tokens_before long, n_tokens long, n_reencoded_chars long")


def edited_counts(docs: DataFrame, edits: Column, ranks: dict[bytes, int], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, n_tokens_edited, n_chars_edited, n_reencoded_chars of every row: trees written, then edited.

    ``edits`` is over the columns of ``plant``. Null text counts as empty.
    """
    trees = stored(plant(docs, ranks, id_col, text_col), "trees")
    return edit_trees(trees, edits, ranks).select("doc_id", F.col("n_tokens_before").alias("n_tokens"), F.col("n_tokens").alias("n_tokens_edited"), F.col("n_chars").cast("long").alias("n_chars_edited"), "n_reencoded_chars")
