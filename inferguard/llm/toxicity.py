"""Toxicity by a weighted finite-state pattern grammar over clauses.

A lexical transducer turns tokens into classes (insult, threat, target, negation, reported
speech, clause end). Three small transducers mark insults and threats as reported, negated or
aimed at somebody; they are composed into one machine that reads a document once and counts
clauses by what was matched in them. The weights of the matched kinds are fitted by logistic
regression on labelled rows, starting from the grammar's own defaults.

The insult lexicon is the seed list plus words and stems learned from a bounded sample of
labelled training rows (``max_fit``): a cover of the toxic rows by precise terms.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, steps, stored, text_rows

# Seed vocabulary of the grammar.
INSULTS = frozenset("idiot moron stupid fool loser scum trash pathetic worthless disgusting clown imbecile dummkopf trottel idiota imbécile connard estúpido".split())
THREATS = frozenset("kill hurt destroy stab strangle töten umbringen tuer frapper matar golpear".split())
TARGETS = frozenset("you your he she they him them this these people du ihr euch dich tu toi vous usted ustedes".split())
NEGATIONS = frozenset("not never isn't aren't wasn't nobody nicht kein keine niemals jamais pas nunca jamás".split())
REPORTS = frozenset("said says wrote quoted claimed alleged called sagte schrieb behauptete disait déclaré dijo afirmó".split())

OTHER, INSULT, THREAT, TARGET, NEGATION, REPORT, END = range(7)
EDGE = re.compile(r"^[^\w]+|[^\w]+$")
STEMS = (4, 5, 6)
DEFAULT = {"insult": 5.0, "threat": 2.0, "reported": -1.0, "negated": -1.0, "aimed": 1.0, "bias": -3.0}


class Transducer:
    """Deterministic: (state, symbol) -> (state, output); a symbol without an arc passes and keeps the state."""

    def __init__(self, arcs: dict):
        self.arcs = arcs

    def step(self, state, symbol):
        return self.arcs.get((state, symbol), (state, symbol))

    def compose(self, after: "Transducer", alphabet, start=(0, 0)) -> "Transducer":
        """The machine that feeds this one's output to ``after``; reachable states only."""
        arcs, todo, seen = {}, [start], {start}
        while todo:
            state = todo.pop()
            for symbol in alphabet:
                left, middle = self.step(state[0], symbol)
                right, out = after.step(state[1], middle)
                arcs[state, symbol] = ((left, right), out)
                if (left, right) not in seen:
                    seen.add((left, right))
                    todo.append((left, right))
        return Transducer(arcs)


def grammar() -> list[list[tuple[int, int]]]:
    """The composed machine as a table: [state][class] -> (state, output).

    Outputs at or above 8 are matches: 8 + 8 * threat + 4 * reported + 2 * negated + aimed.
    """
    hit = [INSULT, THREAT]
    first = lambda x: 8 + 8 * (x == THREAT)
    named = {**{(0, x): (0, first(x)) for x in hit}, **{(1, x): (1, first(x) + 4) for x in hit}, (0, REPORT): (1, REPORT), (1, END): (0, END)}
    matches = [first(x) + r for x in hit for r in (0, 4)]
    negate: dict = {(s, NEGATION): (3, NEGATION) for s in range(4)} | {(s, END): (0, END) for s in range(4)}
    for s in (1, 2, 3):
        negate |= {(s, x): (s - 1, x) for x in (OTHER, TARGET, REPORT)} | {(s, m): (s - 1, m + 2) for m in matches}
    matches += [m + 2 for m in matches]
    aim: dict = {(0, TARGET): (1, TARGET), (1, END): (0, END)} | {(1, m): (1, m + 1) for m in matches}
    both = Transducer(named).compose(Transducer(negate), range(7)).compose(Transducer(aim), range(7), ((0, 0), 0))
    states = {s: i for i, s in enumerate(sorted({s for s, _ in both.arcs}, key=lambda s: (s != ((0, 0), 0), s)))}
    return [[(states[both.arcs[s, c][0]], both.arcs[s, c][1]) for c in range(7)] for s in states]


class Lexicon(dict):
    """Raw token -> class, plus 8 where it ends a clause; fills itself and stays bounded."""

    def __init__(self, insults: frozenset[str], stems: frozenset[str]):
        super().__init__()
        self.insults, self.stems = insults, stems

    def __missing__(self, token: str) -> int:
        if len(self) > 400_000:
            self.clear()
        word = EDGE.sub("", token)
        found = OTHER
        if word in self.insults or any(word[:n] in self.stems for n in STEMS):
            found = INSULT
        else:
            for kind, words in ((THREAT, THREATS), (NEGATION, NEGATIONS), (REPORT, REPORTS), (TARGET, TARGETS)):
                if word in words:
                    found = kind
        self[token] = code = found + 8 * (token[-1] in ".!?;:")
        return code


HITS = re.compile(rb"[\x01\x02\x09\x0a]")


def clause_counts(text: str | None, lexicon: Lexicon, table) -> np.ndarray | None:
    """Clauses by match kind (16 of them); None where nothing matches."""
    if not text:
        return None
    codes = bytes(map(lexicon.__getitem__, text.lower().split()))
    if not HITS.search(codes):
        return None
    counts, state, inside = np.zeros(16), 0, set()
    for code in codes:
        state, out = table[state][code & 7]
        if out >= 8:
            inside.add(out - 8)
        if code & 8:
            for k in inside:
                counts[k] += 1
            inside.clear()
            state, _ = table[state][END]
    for k in inside:
        counts[k] += 1
    return counts


def features(counts: np.ndarray) -> np.ndarray:
    return np.r_[np.log1p(counts), 1.0]


def prior() -> np.ndarray:
    w = np.empty(17)
    for k in range(16):
        w[k] = (DEFAULT["threat"] if k & 8 else DEFAULT["insult"]) + (DEFAULT["reported"] if k & 4 else 0) + (DEFAULT["negated"] if k & 2 else 0) + (DEFAULT["aimed"] if k & 1 else 0)
    w[16] = DEFAULT["bias"]
    return w


def regress(x: np.ndarray, y: np.ndarray, strength: float = 0.1, rounds: int = 40) -> np.ndarray:
    """Logistic regression by Newton steps, pulled towards the grammar's default weights."""
    w0 = prior()
    w = w0.copy()
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + strength * np.eye(len(w)), x.T @ (y - p) - strength * (w - w0))
        w = w + np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-6:
            break
    return w


def held_out():
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def terms_of(text: str) -> set[str]:
    """Words and stems of a text as learnable terms; a stem is marked with a star."""
    words = {EDGE.sub("", t) for t in set(text.lower().split())}
    return {w for w in words if len(w) >= 3} | {f"{w[:n]}*" for w in words for n in STEMS if len(w) >= n}


def _keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in steps(batches):
        keys = []
        for text in batch.column("text").to_pylist():
            w = text.split()
            keys.append(min((xxhash.xxh64_intdigest(" ".join(w[i : i + 5])) >> 1 for i in range(max(1, len(w) - 4))), default=0))
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text"), batch.column("toxic"), pa.array(keys, pa.int64())], ["doc_id", "text", "toxic", "key"])


def _terms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in steps(batches, 400_000):
        got = list(map(terms_of, batch.column("text").to_pylist()))
        marks = np.repeat(batch.column("toxic").to_numpy(zero_copy_only=False), list(map(len, got)))
        yield pa.RecordBatch.from_arrays([pa.array([t for ts in got for t in ts], pa.string()), pa.array(marks, pa.int32())], ["term", "toxic"])


def _present(wanted: frozenset[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches):
            got = [sorted(terms_of(t) & wanted) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(got, pa.list_(pa.string())), batch.column("toxic")], ["doc_id", "terms", "toxic"])

    return run


def _counted(insults: frozenset[str], stems: frozenset[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon, table = Lexicon(insults, stems), grammar()
        for batch in steps(batches):
            got = [clause_counts(t, lexicon, table) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([[0.0] * 16 if c is None else c.tolist() for c in got], pa.list_(pa.float64())), batch.column("toxic")], ["doc_id", "counts", "toxic"])

    return run


#: A term is evidence if it is in so many toxic rows at least, and so large a share of its rows is toxic.
LEAST, PRECISION = 3, 0.9


def cover(rows: list[tuple[list[str], int]], precision: float = PRECISION, least: int = LEAST, depth: int = 4) -> tuple[frozenset[str], frozenset[str]]:
    """Words and stems that mark toxic rows: precise terms, taken while they still cover rows that have fewer than ``depth``."""
    good: dict[str, list[int]] = {}
    bad: dict[str, int] = {}
    for i, (terms, toxic) in enumerate(rows):
        for t in terms:
            if toxic:
                good.setdefault(t, []).append(i)
            else:
                bad[t] = bad.get(t, 0) + 1
    precise = {t: at for t, at in good.items() if len(at) >= least and len(at) >= precision * (len(at) + bad.get(t, 0))}
    depths: dict[int, int] = {}
    taken: set[str] = set()
    # Widest first; of equals the word before its stems, the longer stem before the shorter.
    for t in sorted(precise, key=lambda t: (-len(precise[t]), t.endswith("*"), -len(t), t)):
        if any(f"{t[:n]}*" in taken for n in STEMS if len(t.rstrip("*")) >= n):
            continue
        fresh = [i for i in precise[t] if depths.get(i, 0) < depth]
        if len(fresh) >= least:
            taken.add(t)
            for i in fresh:
                depths[i] = depths.get(i, 0) + 1
    return frozenset(t for t in taken if not t.endswith("*")), frozenset(t[:-1] for t in taken if t.endswith("*"))


class Model:
    def __init__(self, insults=INSULTS, stems=frozenset(), weights=None):
        self.insults, self.stems, self.weights = insults, stems, prior() if weights is None else weights


def fit(docs: DataFrame, labels: DataFrame, max_fit: int = 12_000) -> Model:
    """Model from at most about ``max_fit`` labelled rows that are not held out; the grammar's defaults where there are none.

    All terms of the sample that are precise enough are weighed, and rows in order of their ids,
    so the same tables give the same model. A doc_id with several labels is toxic if one says so. Near copies among the sample (same least hash of five-word runs) count once, so that the
    words of one much copied text do not look like evidence.
    """
    marks = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("toxic"))
    n = marks.count()
    if not n:
        return Model()
    chosen = F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < 1_000_000 * min(1.0, max_fit / n)
    rows = text_rows(docs).where(F.col("text").isNotNull() & chosen).join(marks.where(chosen), "doc_id").select("doc_id", "text", "toxic")
    firsts = rows.mapInArrow(_keyed, "doc_id long, text string, toxic int, key long").groupBy("key", "toxic").agg(F.min(F.struct("doc_id", "text")).alias("row"))
    sample = stored(firsts.select("row.doc_id", "row.text", "toxic"), "toxic-sample")
    toxic = sample.where("toxic = 1").count()
    if not toxic:
        return Model()
    seen = sample.select("text", "toxic").mapInArrow(_terms, "term string, toxic int").groupBy("term").agg(F.sum("toxic").alias("bad"), F.count("*").alias("n"))
    least = max(LEAST, toxic // 400)
    wanted = seen.where((F.col("bad") >= least) & (F.col("bad") >= PRECISION * F.col("n")))
    terms = frozenset(r["term"] for r in wanted.select("term").collect())
    got = sample.mapInArrow(_present(terms), "doc_id long, terms array<string>, toxic int").toArrow().sort_by([("doc_id", "ascending"), ("toxic", "ascending")])
    words, stems = cover(list(zip(got["terms"].to_pylist(), got["toxic"].to_pylist())))
    words = words | INSULTS
    got = sample.mapInArrow(_counted(words, stems), "doc_id long, counts array<double>, toxic int").toArrow().sort_by([("doc_id", "ascending"), ("toxic", "ascending")])
    discard(sample)
    x = np.stack([features(np.array(c)) for c in got["counts"].to_pylist()])
    return Model(words, stems, regress(x, np.array(got["toxic"].to_pylist(), dtype=float)))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted, clauses of every row.

    Null and empty texts match nothing and get the bias alone. Each row is judged by its text
    alone, so rows that repeat an id, or have none, too. No rows: no rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon, table = Lexicon(model.insults, model.stems), grammar()
        for batch in steps(batches):
            got = [clause_counts(t, lexicon, table) for t in batch.column("text").to_pylist()]
            z = np.array([features(np.zeros(16) if c is None else c) @ model.weights for c in got])
            p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("held_out"), pa.array(p), pa.array((p >= 0.5).astype(np.int32)), pa.array([0 if c is None else int(c.sum()) for c in got], pa.int32())],
                ["doc_id", "held_out", "score", "predicted", "clauses"],
            )

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int, clauses int")
