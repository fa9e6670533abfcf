"""Training-data operators against brute force on small planted tables, and their edge cases."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from inferguard.llm import edit_counts, exact_dedup, langid, mixing, pieces, quality, simhash, suffix_dedup, toxicity, window_index
from inferguard.llm.common import WORDS, components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, fp string, row string, key string"


def table(spark, texts, ids=None):
    ids = list(range(len(texts))) if ids is None else ids
    rows = [(i, t, "en" if i is not None and i % 2 else "de", "s", len(t or ""), "x", "y", "z") for i, t in zip(ids, texts)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def texts():
    r = random.Random(5)
    words = ["".join(r.choices("abcdefgäß梦", k=r.randint(1, 7))) for _ in range(300)]
    prose = lambda n: " ".join(r.choices(words, k=n))
    base = prose(80)
    passage = prose(60)
    near = [base.replace(" ", "  ", k) for k in range(4)] + [base + " tail"] + [base] * 3
    shared = [f"{prose(30)} {passage} {prose(20)}" for _ in range(4)]
    return [*near, *shared, *[prose(r.randint(1, 120)) for _ in range(20)], None, "", " \n", "a", "ab " * 700, "x" * 900, "▁ a  b\t▁\n", "line\nline\nline"]


def test_exact(spark, texts):
    got = {r["doc_id"]: r for r in exact_dedup.exact_groups(table(spark, texts)).collect()}
    norm = [(t or "").translate({c: None for c in (32, 9, 10, 11, 12, 13)}) for t in texts]
    for i, n in enumerate(norm):
        group = [j for j, m in enumerate(norm) if m == n]
        keep = min(group, key=lambda j: (-len(texts[j] or ""), j))
        r = got[i]
        assert (r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) == (keep, len(group), keep == i, hashlib.sha256(n.encode()).hexdigest())


def test_simhash(spark, texts):
    got = {r["doc_id"]: r for r in simhash.near_components(table(spark, texts)).collect()}
    prints = []
    for t in texts:
        w = WORDS.findall((t or "").translate(simhash.LOWER))
        grams = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([" ".join(w)] if w else [])
        hs = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        prints.append(sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs)))
    root = list(range(len(prints)))
    for _ in prints:
        for i, a in enumerate(prints):
            for j, b in enumerate(prints):
                if (a ^ b).bit_count() <= 3:
                    root[i] = root[j] = min(root[i], root[j])
    assert all(got[i]["fingerprint"] == f"{p:016x}" and got[i]["component_id"] == root[i] for i, p in enumerate(prints))


def test_crowded_blocks(spark):
    r = np.random.default_rng(1)
    seed = 0x0123456789ABCDEF
    prints = {seed ^ sum(1 << int(b) for b in r.choice(64, k, replace=False)) for k in (0, 1, 2, 3, 5, 6) for _ in range(60)}
    df = spark.createDataFrame([(simhash.signed(p),) for p in prints], "fp long")
    few = {(x["node"], x["root"]) for x in components(simhash.links(df, limit=8)).collect()}
    assert few == {(x["node"], x["root"]) for x in components(simhash.links(df)).collect()} and few


def test_windows(spark, texts):
    got = {r["doc_id"]: r for r in window_index.removed_words(table(spark, texts), batches=3).collect()}
    words = [WORDS.findall(t) if t else [] for t in texts]
    first = {}
    for i, w in enumerate(words):
        for k in range(len(w) - 12):
            first.setdefault(tuple(w[k : k + 13]), i)
    for i, w in enumerate(words):
        gone = set()
        for k in range(len(w) - 12):
            if first[tuple(w[k : k + 13])] < i:
                gone |= set(range(k, k + 13))
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept_sha256"]) == (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())


def test_compaction_keeps_answers(spark, texts):
    rows = table(spark, texts).select("doc_id", "text")
    index = window_index.WindowIndex(spark)
    index.add(rows.where("doc_id < 4"), rows.where("doc_id < 4"))
    index.add(rows.where("doc_id between 4 and 8"), rows.where("doc_id <= 8"))
    index.compact()
    assert len(index.runs) == 1
    found = index.add(rows.where("doc_id > 8"), rows)
    assert {r["doc_id"] for r in found.collect()} >= {9, 10, 11}
    index.close()


def brute_bytes(raws, length=200):
    seen = Counter(b[k : k + length] for b in raws for k in range(len(b) - length + 1))
    for b in raws:
        gone = np.zeros(len(b), dtype=bool)
        for k in range(len(b) - length + 1):
            if seen[b[k : k + length]] > 1:
                gone[k : k + length] = True
        yield gone


def test_suffixes(spark, texts):
    for limit in (16_000_000, 600):
        rows = table(spark, texts).select("doc_id", "text", F.col("doc_id").alias("row"))
        places = suffix_dedup.repeats(rows.select("row", "text"), limit)
        got = {r["row"]: r["places"] for r in places.collect()}
        for i, (t, gone) in enumerate(zip(texts, brute_bytes([(t or "").encode() for t in texts]))):
            mine = np.zeros(len(gone), dtype=bool)
            for p in got.get(i) or []:
                for a, b in zip(p["runs"][::2], p["runs"][1::2]):
                    mine[p["at"] + a : p["at"] + b + 199] = True
            assert (mine == gone).all(), i
    out = {r["doc_id"]: r for r in suffix_dedup.removed_bytes(table(spark, texts)).collect()}
    assert len(out) == len(texts) and out[texts.index(None)]["n_bytes"] == 0


def test_interval_expansion():
    r = random.Random(2)
    for _ in range(20):
        contexts = ["".join(r.choices("ab", k=r.randint(3, 60))).encode() for _ in range(5)]
        seen = Counter(c[k : k + 6] for c in contexts for k in range(len(c) - 5))
        for c, starts in zip(contexts, suffix_dedup.repeated_starts(contexts, 6)):
            assert starts.tolist() == [k for k in range(len(c) - 5) if seen[c[k : k + 6]] > 1]


def test_quality(spark, texts):
    got = {r["doc_id"]: r for r in quality.quality_cascade(table(spark, texts)).collect()}
    for i, t in enumerate(texts):
        w = WORDS.findall(t or "")
        win = Counter(tuple(w[k : k + 8]) for k in range(len(w) - 7))
        rep = {k + d for k in range(len(w) - 7) if win[tuple(w[k : k + 8])] > 1 for d in range(8)}
        lines = [x for x in (t or "").split("\n") if WORDS.search(x)]
        r = got[i]
        assert (r["n_words"], r["word_chars"], r["n_dup_lines"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), len(lines) - len(set(lines)), len(rep))
        assert r["base_failed"] == (len(w) < 20 or 100 * len(rep) > 30 * len(w)) and not (r["base_failed"] and r["kept"])


def test_mixing_meets_targets(spark):
    rows = [(f"s{i % 2}", "en" if i % 3 else "de", "a" if i % 5 else "b", 100 + i) for i in range(30)]
    cells = spark.createDataFrame(rows, "mix_source string, mix_lang string, mix_topic string, tokens long").groupBy("mix_source", "mix_lang", "mix_topic").agg(F.sum("tokens").alias("tokens"))
    raked = mixing.rake(cells, {"source": {"s0": 0.8, "s1": 0.2}, "lang": {"en": 0.5, "de": 0.5}}, rounds=30)
    total = raked.agg(F.sum("weight")).first()[0]
    share = {r[0]: r[1] / total for r in raked.groupBy("mix_source").agg(F.sum("weight")).collect()}
    assert share["s0"] == pytest.approx(0.8, abs=1e-3)


def test_similar_dedup_finds_every_pair(spark):
    r = random.Random(9)
    texts = []
    for k in range(60):  # copies with 0 to 8 changed words of 120: Jaccard on both sides of 0.8
        words = [f"w{r.randint(0, 3000)}" for _ in range(120)]
        for n in range(r.randint(1, 5)):
            other = list(words)
            for at in r.sample(range(120), n * 2):
                other[at] = f"x{k}{n}{at}"
            texts.append(" ".join(other))
    texts += [None, "", "one two", "ONE two"]
    r.shuffle(texts)
    sets = [frozenset(simhash.shingle_set(t, 5).tolist()) for t in texts]
    root = list(range(len(texts)))
    for j in range(len(texts)):
        for i in range(j):
            if sets[i] == sets[j] or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                root = [min(root[i], root[j]) if x in (root[i], root[j]) else x for x in root]
    got = {x["doc_id"]: x["component_id"] for x in simhash.similar_components(table(spark, texts)).collect()}
    assert got == dict(enumerate(root)) and len(set(root)) < len(texts) - 40
    assert {x["doc_id"] for x in simhash.similar_dedup(table(spark, texts)).collect()} == set(root)
    assert simhash.near_dedup(table(spark, texts)).count() > len(set(root))
    assert simhash.similar_dedup(table(spark, [])).count() == 0
    assert simhash.similar_dedup(table(spark, ["a b", "a b", None], [None, 3, None])).count() == 3


def test_bounded_mixing_draws_what_full_cells_cannot_give(spark):
    r = random.Random(8)
    rows = []
    for i in range(6000):  # one hot source; contacts are few, so their share cannot be reached
        text = " ".join(r.choices(["alpha", "beta", "gamma"], k=r.randint(5, 15))) + (" a@b" if r.random() < 0.02 else "")
        rows.append((i, text, "en" if r.random() < 0.8 else "de", "hot" if r.random() < 0.9 else f"s{r.randint(0, 2)}"))
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    seen = mixing.described(docs)
    raked = mixing.rake_within(mixing.cells_of(seen))
    assert raked.where("weight > tokens * (1 + 1e-9)").isEmpty()
    report = {(x["dimension"], x["label"]): x for x in mixing.target_report(raked).collect()}
    assert all(x["fitted"] == pytest.approx(x["reachable"], abs=1e-5) for x in report.values())
    assert not report["topic", "contact"]["met"] and report["lang", "de"]["met"]
    drawn = mixing.calibrated(docs, bounded=True).where("chosen").select("mix_source", "mix_topic", "mix_tokens").toPandas()
    total = seen.agg(F.sum("mix_tokens")).first()[0]
    assert drawn.mix_tokens.sum() / total == pytest.approx(0.5, abs=0.02)
    for d in ("source", "topic"):
        for label, n in drawn.groupby(f"mix_{d}").mix_tokens.sum().items():
            assert n / drawn.mix_tokens.sum() == pytest.approx(report[d, label]["reachable"], abs=0.02)
    lost = mixing.calibrated(docs).where("chosen").agg(F.sum("mix_tokens")).first()[0]
    assert lost / total < 0.48


def test_pieces_match_brute_force_and_round_trip(texts):
    chars = sorted({c for t in texts for c in t or ""} - set("▁梦"))
    r = random.Random(7)
    extra = {"▁" + "".join(r.choices("abcdef", k=2)) for _ in range(20)} | {"".join(r.choices("abcdef", k=3)) for _ in range(30)} | {"▁", "▁▁"}
    plain = sorted({c for c in chars if c != " "} | extra)
    names = [f"<0x{b:02X}>" for b in range(256)] + plain
    v = pieces.Vocabulary(names, [0.0] * 256 + [-r.random() * 8 for _ in plain], ["byte"] * 256 + ["piece"] * len(plain))
    score = {p: v.score[256 + k] for k, p in enumerate(plain)}
    for t in texts:
        edges, ids = v.encode([t])
        assert v.decode(ids.tolist()) == (t or "")
        if t and "▁" not in t and len(t) < 400:
            s = ("▁" + t.replace(" ", "▁"))
            best = [0.0] + [-1e18] * len(s)
            for e in range(1, len(s) + 1):
                for b in range(max(0, e - 4), e):
                    g = score.get(s[b:e], v.unknown if e - b == 1 else None)
                    if g is not None:
                        best[e] = max(best[e], best[b] + g)
            mine, k = 0.0, 0
            ids = ids.tolist()
            while k < len(ids):
                if ids[k] >= 256:
                    mine, k = mine + v.score[ids[k]], k + 1
                else:
                    first = ids[k]
                    mine, k = mine + v.unknown, k + (1 if first < 0x80 else 4 if first >= 0xF0 else 3 if first >= 0xE0 else 2)
            assert mine == pytest.approx(best[-1])


def test_edit_counts(texts):
    count = lambda s: len(s.split(" "))
    try:
        enc = edit_counts.encoding(edit_counts.load_ranks("/opt/tokenizers/byte_bpe_50k.tiktoken"))
    except OSError:
        pytest.skip("no vocabulary here")
    count = lambda s: len(enc.encode_ordinary(s))
    r = random.Random(3)
    for t in texts:
        t = t or ""
        tree = edit_counts.TokenTree(t, count)
        for _ in range(12):
            at, cut, put = r.randint(0, len(t) + 3), r.randint(0, 40), r.choice(["", " ", "x", "  \n", " new words here", "12 ", "word " * 200])
            tree.edit(at, cut, put)
            at = min(at, len(t))
            t = t[:at] + put + t[at + cut :]
            assert tree.text() == t and tree.total == count(t) and tree.length == len(t)


def test_language_and_toxicity(spark):
    r = random.Random(1)
    en, de = ["the", "that", "with", "have", "this"], ["der", "nicht", "und", "über", "schön"]
    docs = [(i, " ".join(r.choices(en if i % 2 else de, k=40)) + (" you moron." if i % 7 == 0 else "."), "en" if i % 2 else "de") for i in range(200)]
    docs += [(1000, None, None), (1001, "", "en"), (1002, "123 !!", "en")]
    df = spark.createDataFrame(docs, "doc_id long, text string, lang string")
    got = {x["doc_id"]: x for x in langid.predict(df, langid.fit(df)).collect()}
    assert all(got[i]["lang_pred"] == lang for i, _, lang in docs[:200]) and {got[i]["lang_pred"] for i in (1000, 1001, 1002)} == {"und"}
    labels = spark.createDataFrame([(i, int(i % 7 == 0)) for i in range(200)], "doc_id long, toxic int")
    got = {x["doc_id"]: x for x in toxicity.score(df, toxicity.fit(df, labels)).collect()}
    assert all(got[i]["predicted"] == int(i % 7 == 0) for i in range(200)) and got[1000]["predicted"] == 0
    none = toxicity.fit(df, labels.where("false"))
    assert toxicity.score(df, none).count() == 203
    assert langid.predict(df, langid.fit(df.where("false"))).where("lang_pred <> 'und'").isEmpty()


def test_grammar_marks_clauses():
    lexicon, t = toxicity.Lexicon(toxicity.INSULTS, frozenset()), toxicity.grammar()
    kinds = lambda s: np.flatnonzero(toxicity.clause_counts(s, lexicon, t)).tolist()
    assert kinds("a moron.") == [0] and kinds("you moron.") == [1] and kinds("you are not a moron.") == [3]
    assert kinds("he said you moron.") == [5] and kinds("i kill you.") == [8]
    assert kinds("he said no. a moron.") == [0]


def test_empty_tables(spark):
    empty = table(spark, [])
    for f in (exact_dedup.exact_groups, simhash.near_components, window_index.removed_words, suffix_dedup.removed_bytes, quality.quality_cascade, exact_dedup.exact_dedup, simhash.near_dedup):
        assert f(empty).count() == 0
    assert mixing.calibrated(empty).count() == 0


def test_null_ids(spark):
    df = table(spark, ["one two three", "one two three", None, "x"], [None, 3, None, 3])
    assert exact_dedup.exact_groups(df).count() == 4
    assert simhash.near_components(df).count() == 4
    assert window_index.removed_words(df).count() == 4
    assert mixing.calibrated(df).count() == 4
    assert simhash.near_dedup(df).count() >= 2
