"""Unigram piece encoding and decoding: Viterbi over a double-array trie of scored pieces.

A step's new segments (a run of spaces and what follows) are encoded together: every start
position walks the trie at once, then the best path of all segments advances by end position,
one vectorised step per length. What a worker has encoded it keeps, up to a bound, so a common
segment takes the search once. Characters without a piece fall back to byte pieces;
a space becomes the marker U+2581 and comes back on decoding. A literal U+2581 in a text is
written as its bytes, so that decoding returns every text exactly.
"""

from __future__ import annotations

import re
from array import array
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import steps, text_rows

MARK = "▁"
#: As in the public library: a character without a piece costs this much more than the worst piece.
UNKNOWN_PENALTY = 10.0
SEGMENT = re.compile(r" +[^ ]*|[^ ]+")
#: Longer segments (bytes) take a plain loop instead of one vector step per length.
LONG = 192
#: Bounds of what a worker keeps (segments, tokens), and bytes of new segments searched at once.
KEPT_SEGMENTS, KEPT_TOKENS, SEARCHED = 120_000, 1_500_000, 250_000


@dataclass
class Trie:
    """Double array: child of s by byte b is t = base[s] + b where check[t] == s."""

    base: np.ndarray
    check: np.ndarray
    value: np.ndarray

    @classmethod
    def build(cls, keys: dict[bytes, int]) -> "Trie":
        children: list[dict[int, int]] = [{}]
        at = {}
        for key in sorted(keys):
            node = 0
            for b in key:
                node = children[node].setdefault(b, len(children))
                if node == len(children):
                    children.append({})
            at[node] = keys[key]
        base, check, value = [0] * 1024, [-1] * 1024, [-1] * 1024
        check[0] = -2
        # Nodes of one child fill the first gap; others look on from where the last one fitted.
        place, free, hint = {0: 0}, 257, 1
        todo = [0]
        for node in todo:
            labels = sorted(children[node])
            if not labels:
                continue
            while check[free] != -1:
                free += 1
            b = free - labels[0] if len(labels) == 1 else hint
            while any(check[b + x] != -1 for x in labels):
                b += 1
            hint = hint if len(labels) == 1 else b
            s = place[node]
            base[s] = b
            for x in labels:
                child = children[node][x]
                check[b + x], place[child] = s, b + x
                value[b + x] = at.get(child, -1)
                todo.append(child)
            if max(b, free) + 768 > len(check):
                for array, blank in ((base, 0), (check, -1), (value, -1)):
                    array += [blank] * len(array)
        # A node without children keeps base 0; check never names it, so no walk goes on.
        return cls(np.array(base, dtype=np.int32), np.array(check, dtype=np.int32), np.array(value, dtype=np.int32))


class Vocabulary:
    """Pieces with log scores, the byte pieces, and the trie over the ordinary ones."""

    def __init__(self, pieces: list[str], scores: list[float], kinds: list[str], prefix: bool = True):
        """``kinds``: 'piece', 'byte' or 'control' for each id; ``prefix`` adds one space before a text."""
        self.prefix = prefix
        self.score = np.array(scores, dtype=np.float64)
        plain = {p.encode(): i for i, (p, k) in enumerate(zip(pieces, kinds)) if k == "piece" and p}
        if any(MARK in p.lstrip(MARK) for p, k in zip(pieces, kinds) if k == "piece"):
            raise ValueError("a piece has the space marker after another character")
        self.trie = Trie.build(plain)
        self.longest = max(map(len, plain), default=1)
        self.unknown = float(min(self.score[list(plain.values())], default=0.0)) - UNKNOWN_PENALTY
        found = {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(pieces, kinds)) if k == "byte"}
        if len(found) != 256:
            raise ValueError("byte fallback needs 256 byte pieces")
        self.byte_ids = np.array([found[b] for b in range(256)], dtype=np.int32)
        self.forget()
        self.raw = [bytes([int(p[3:5], 16)]) if k == "byte" else b"" if k == "control" else p.replace(MARK, " ").encode() for p, k in zip(pieces, kinds)]

    @classmethod
    def from_file(cls, path: str) -> "Vocabulary":
        """Read a public model file. Merge-rank files have no log scores; there, the score of rank r is -log(r + 2), and pieces without a rank come last."""
        import sentencepiece

        m = sentencepiece.SentencePieceProcessor(model_file=path)
        ids = range(m.get_piece_size())
        kinds = ["byte" if m.is_byte(i) else "control" if m.is_control(i) or m.is_unknown(i) or m.is_unused(i) else "piece" for i in ids]
        scores = [m.get_score(i) for i in ids]
        plain = [scores[i] for i in ids if kinds[i] == "piece"]
        if all(float(s).is_integer() for s in plain):
            last = max(-s for s in plain if s > -1e6)
            scores = [-float(np.log(min(-s, last + 1) + 2)) for s in scores]
        return cls([m.id_to_piece(i) for i in ids], scores, kinds)

    def forget(self) -> None:
        """Drop the kept segments: segment -> place, and where each place's tokens start."""
        self.places: dict[str, int] = {}
        self.starts, self.tokens = np.zeros(1, dtype=np.int64), np.zeros(0, dtype=np.int32)

    def encode(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(offsets, ids): ids of text i are ids[offsets[i]:offsets[i + 1]]. Null and empty texts have none."""
        if len(self.places) > KEPT_SEGMENTS or len(self.tokens) > KEPT_TOKENS:
            self.forget()
        places, known = self.places, len(self.places)
        order = array("q")
        counts = []
        for text in texts:
            before = len(order)
            if text:
                order.extend([places.setdefault(s, len(places)) for s in SEGMENT.findall(f" {text}" if self.prefix else text)])
            counts.append(len(order) - before)
        self._learn(list(islice(places, known, None)))
        seg = np.frombuffer(order, dtype=np.int64) if order else np.zeros(0, dtype=np.int64)
        sizes = np.diff(self.starts)[seg]
        ends = np.cumsum(sizes)
        total = int(ends[-1]) if len(ends) else 0
        at = np.arange(total)
        at += np.repeat(self.starts[seg] - (ends - sizes), sizes)
        edges = np.r_[0, ends][np.r_[0, np.cumsum(counts, dtype=np.int64)]]
        return edges.astype(np.int64), self.tokens[at]

    def _learn(self, fresh: list[str]) -> None:
        """Search the new segments, some at a time, and keep their tokens in order of place."""
        starts, tokens, lo, size = [self.starts], [self.tokens], 0, 0
        last = int(self.starts[-1])
        for i, s in enumerate(fresh):
            size += len(s)
            if size >= SEARCHED or i + 1 == len(fresh):
                found, ids = self._segments(fresh[lo : i + 1])
                starts.append(last + found[1:])
                tokens.append(ids)
                last, lo, size = last + len(ids), i + 1, 0
        self.starts, self.tokens = np.concatenate(starts), np.concatenate(tokens)

    def decode(self, ids) -> str:
        raw = self.raw
        text = b"".join([raw[i] for i in ids]).decode("utf-8", "replace")
        return text[1:] if self.prefix and text.startswith(" ") else text

    def _segments(self, segments: list[str]) -> tuple[np.ndarray, np.ndarray]:
        if not segments:
            return np.zeros(1, dtype=np.int64), np.zeros(0, dtype=np.int32)
        # A literal marker becomes byte FF, which no piece has; it is written as three bytes below.
        coded = [s.replace(MARK, "\udcff").replace(" ", MARK).encode("utf-8", "surrogateescape") for s in segments]
        sizes = np.array([len(c) for c in coded], dtype=np.int64)
        data = np.frombuffer(b"".join(coded), dtype=np.uint8)
        first = np.cumsum(sizes) - sizes
        start, stop, piece, gain = self._candidates(data, np.repeat(first + sizes, sizes))
        own = np.repeat(np.arange(len(segments), dtype=np.int32), sizes)
        back = self._paths(first, sizes, own, start, stop, gain)
        del gain, own
        return self._spell(data, first, sizes, back, start, stop, piece)

    def _candidates(self, data: np.ndarray, limit: np.ndarray):
        """Every piece at every character start, and an unknown where no piece is one character long."""
        heads = np.flatnonzero((data & 0xC0) != 0x80)
        lead = data[heads]
        width = np.select([lead < 0x80, lead == 0xFF, lead >= 0xF0, lead >= 0xE0], [1, 1, 4, 3], 2)
        at, node, depth = heads, np.zeros(len(heads), dtype=np.int32), 0
        single = np.zeros(len(data), dtype=bool)
        char = np.zeros(len(data), dtype=np.int64)
        char[heads] = width
        starts, stops, pieces = [], [], []
        while len(at) and depth < self.longest:
            child = self.trie.base[node] + data[at + depth]
            ok = self.trie.check[child] == node
            at, node = at[ok], child[ok]
            depth += 1
            value = self.trie.value[node]
            hit = value >= 0
            starts.append(at[hit])
            stops.append(at[hit] + depth)
            pieces.append(value[hit])
            single[at[hit & (char[at] == depth)]] = True
            more = at + depth < limit[at]
            at, node = at[more], node[more]
        bare = heads[~single[heads]]
        start = np.concatenate([*starts, bare])
        stop = np.concatenate([*stops, bare + char[bare]])
        piece = np.concatenate([*pieces, np.full(len(bare), -1, dtype=np.int32)])
        return start, stop, piece, np.where(piece >= 0, self.score[piece], self.unknown)

    def _paths(self, first, sizes, own, start, stop, gain) -> np.ndarray:
        """For each end position the best candidate that stops there (slots: one more per segment than bytes)."""
        slot_in, slot_out = start + own[start], stop + own[start]
        best = np.full(int(sizes.sum()) + len(sizes), -np.inf)
        best[first + np.arange(len(first))] = 0.0
        back = np.full(len(best), -1, dtype=np.int64)
        length = sizes[own[start]]
        reach = stop - first[own[start]]
        for part in (np.flatnonzero(length <= LONG), np.flatnonzero(length > LONG)):
            if not len(part):
                continue
            vector = length[part[0]] <= LONG
            part = part[np.lexsort((start[part], slot_out[part], reach[part]) if vector else (start[part], slot_out[part]))]
            if vector:
                cuts = np.flatnonzero(np.r_[True, np.diff(reach[part]) > 0, True])
                for lo, hi in zip(cuts, cuts[1:]):
                    c = part[lo:hi]
                    out = slot_out[c]
                    value = best[slot_in[c]] + gain[c]
                    groups = np.flatnonzero(np.r_[True, out[1:] != out[:-1]])
                    top = np.maximum.reduceat(value, groups)
                    wins = np.where(value == np.repeat(top, np.diff(np.r_[groups, len(c)])), np.arange(len(c)), len(c))
                    best[out[groups]] = top
                    back[out[groups]] = c[np.minimum.reduceat(wins, groups)]
            else:
                for c, a, z, g in zip(part.tolist(), slot_in[part].tolist(), slot_out[part].tolist(), gain[part].tolist()):
                    if best[a] + g > best[z]:
                        best[z], back[z] = best[a] + g, c
        return back

    def _spell(self, data, first, sizes, back, start, stop, piece):
        """Follow the best candidates back from every segment's end and write the ids forward."""
        seg = np.arange(len(first))
        slot = first + sizes + seg
        segs, steps_, cands, k = [], [], [], 0
        while len(seg):
            if len(seg) < 4:  # the last long ones: one at a time
                for s, z in zip(seg.tolist(), slot.tolist()):
                    chain, z, low = [], z, int(first[s]) + s
                    while z > low:
                        chain.append(int(back[z]))
                        z = int(start[chain[-1]]) + s
                    segs.append(np.full(len(chain), s))
                    steps_.append(np.arange(k, k + len(chain)))
                    cands.append(np.array(chain, dtype=np.int64))
                break
            c = back[slot]
            segs.append(seg)
            steps_.append(np.full(len(seg), k))
            cands.append(c)
            slot = start[c] + seg
            live = slot > first[seg] + seg
            seg, slot = seg[live], slot[live]
            k += 1
        segs, steps_, cands = np.concatenate(segs), np.concatenate(steps_), np.concatenate(cands)
        order = np.lexsort((-steps_, segs))
        segs, cands = segs[order], cands[order]
        ids, a, z = piece[cands], start[cands], stop[cands]
        literal = (ids < 0) & (data[a] == 0xFF)
        each = np.where(ids >= 0, 1, np.where(literal, 3, z - a))
        offsets = np.cumsum(each) - each
        nth = np.arange(int(each.sum())) - np.repeat(offsets, each)
        byte = np.where(np.repeat(literal, each), np.frombuffer(MARK.encode(), dtype=np.uint8)[np.minimum(nth, 2)], data[np.minimum(np.repeat(a, each) + nth, len(data) - 1)])
        tokens = np.where(np.repeat(ids >= 0, each), np.repeat(ids, each), self.byte_ids[byte])
        per = np.bincount(segs, weights=each, minlength=len(first)).astype(np.int64)
        return np.r_[0, np.cumsum(per)], tokens.astype(np.int32)


def encode_documents(docs: DataFrame, vocabulary: Vocabulary, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, token_ids, round_trip (decoding gives the text back) of every row.

    Null and empty texts have no tokens and count as given back. Rows that repeat an id, or have
    none, are encoded each for itself. No rows: no rows. Other columns are not read.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary
        for batch in steps(batches, 350_000):
            texts = batch.column("text").to_pylist()
            edges, ids = v.encode(texts)
            same = [v.decode(ids[a:b].tolist()) == (t or "") for t, a, b in zip(texts, edges.tolist(), edges[1:].tolist())]
            lists = pa.ListArray.from_arrays(pa.array(edges.astype(np.int32)), pa.array(ids))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(np.diff(edges)), lists, pa.array(same)], ["doc_id", "n_tokens", "token_ids", "round_trip"])

    return text_rows(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_tokens long, token_ids array<int>, round_trip boolean")
