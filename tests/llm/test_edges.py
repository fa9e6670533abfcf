"""Repeated ids, nulls, clashing names, empty tables and order of arrival; digests and scores against brute force."""

import hashlib
import random
from collections import Counter

import duckdb
import numpy as np
import pandas as pd
import pytest

import corpus_pipeline
from inferguard.llm import edit_counts, exact_dedup, langid, mixing, pieces, quality, simhash, suffix_dedup, toxicity, window_index
from inferguard.llm.common import WORDS
from inferguard.llm.queries import EXACT_SQL

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def table(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def rows():
    r = random.Random(11)
    words = ["".join(r.choices("abcdeé", k=r.randint(1, 7))) for _ in range(200)]
    prose = lambda n: " ".join(r.choices(words, k=n))
    passage = prose(60)
    out = [(k, f"{prose(15)} {passage} {prose(k)}") for k in range(8)]
    # One id with two texts, one whole row twice, and ids that are missing.
    return [*out, (3, passage), (3, passage + " more"), (5, out[5][1]), (5, out[5][1]), (None, passage), (None, passage), (None, None), (9, None), (9, ""), (10, "a b"), (10, "ab"), (11, "x" * 5000)]


def removed(words, starts, width):
    gone = {k + d for k in starts for d in range(width)}
    return [w for k, w in enumerate(words) if k not in gone], len(gone)


def test_windows_with_repeated_ids(spark, rows):
    first: dict = {}
    for i, t in rows:
        w = WORDS.findall(t or "")
        for k in range(len(w) - 12):
            if i is not None:
                first[tuple(w[k : k + 13])] = min(i, first.get(tuple(w[k : k + 13]), i))
    want = []
    for i, t in rows:
        w = WORDS.findall(t or "")
        starts = [k for k in range(len(w) - 12) if i is not None and first[tuple(w[k : k + 13])] < i]
        kept, n = removed(w, starts, 13)
        want.append((i, len(w), n, hashlib.sha256(" ".join(kept).encode()).hexdigest()))
    for batches in (1, 4):
        got = [tuple(r) for r in window_index.removed_words(table(spark, rows), batches).collect()]
        assert sorted(got, key=str) == sorted(want, key=str)
    assert any(x[2] for x in want)


def test_window_index_keeps_one_run(spark, rows):
    index = window_index.WindowIndex(spark)
    docs = window_index.signed_rows(table(spark, rows))
    sizes = []
    for a, z in ((0, 3), (3, 6), (6, 20)):
        index.add(docs.where((docs.doc_id >= a) & (docs.doc_id < z)))
        sizes.append(len(index.runs))
    index.compact()
    assert sizes == [1, 2, 2] and len(index.runs) == 1
    held = sum(len(window_index.unpacked(r["h"])) for r in index._run(index.runs[0]).collect())
    assert held == len({tuple(w[k : k + 13]) for i, t in rows if i is not None for w in [WORDS.findall(t or "")] for k in range(len(w) - 12)})
    index.close()


def test_a_check_that_differs_is_no_match():
    h, c = np.array([5, 5, 9, 9], dtype=np.uint64), np.array([1, 2, 1, 7], dtype=np.uint32)
    assert window_index.known(h, c, np.array([5, 5, 9], dtype=np.uint64), np.array([3, 2, 1], dtype=np.uint32)).tolist() == [False, True, True, False]
    order, first = window_index.ordered(np.array([9, 5, 9, 5], dtype=np.uint64), np.array([1, 2, 1, 3], dtype=np.uint32))
    assert sorted(order[first].tolist()) == [0, 1, 3]
    assert window_index.unpacked(window_index.packed(h)).tolist() == h.tolist()


def test_bytes_digests_with_repeated_ids(spark, rows):
    raws = [(t or "").encode() for _, t in rows]
    seen = Counter(b[k : k + 200] for b in raws for k in range(len(b) - 199))
    want = []
    for (i, _), b in zip(rows, raws):
        gone = np.zeros(len(b) + 1, dtype=bool)
        for k in range(len(b) - 199):
            if seen[b[k : k + 200]] > 1:
                gone[k : k + 200] = True
        spans = sum(1 for k in range(len(b)) if gone[k] and (k == 0 or not gone[k - 1]))
        kept = bytes(x for x, g in zip(b, gone) if not g)
        want.append((i, len(b), len(b) - len(kept), spans, hashlib.sha256(kept).hexdigest()))
    got = [tuple(r) for r in suffix_dedup.removed_bytes(table(spark, rows)).collect()]
    assert sorted(got, key=str) == sorted(want, key=str) and any(0 < x[2] < x[1] for x in want)


def test_large_groups_are_dealt_out_again(spark):
    r = random.Random(4)
    gram = "".join(r.choices("abcdefgh", k=64))
    tail = "".join(r.choices("ijkl", k=180))
    texts = ["".join(r.choices("abcdefgh", k=180)) + gram + (tail if k % 3 == 0 else "".join(r.choices("mnop", k=180))) for k in range(40)]
    df = spark.createDataFrame([(k, 0, t) for k, t in enumerate(texts)], "row long, sig long, text string")
    seen = Counter(t[k : k + 200] for t in texts for k in range(len(t) - 199))
    for limit in (100, 2_000, 10**9):
        got = {x["row"]: x["places"] for x in suffix_dedup.repeats(df, limit).collect()}
        for i, t in enumerate(texts):
            mine = {p["at"] + s for p in got.get(i) or [] for a, b in zip(p["runs"][::2], p["runs"][1::2]) for s in range(a, b)}
            assert mine == {k for k in range(len(t) - 199) if seen[t[k : k + 200]] > 1}


def test_exact_keeps_one_row_of_each_group(spark, rows):
    got = exact_dedup.exact_groups(table(spark, rows), hot=4).toPandas()
    documents = pd.DataFrame(rows, columns=["doc_id", "text"]).astype({"doc_id": "Int64"})
    con = duckdb.connect()
    con.register("documents", documents)
    want = con.execute(EXACT_SQL.replace("ORDER BY size DESC, doc_id", "ORDER BY size DESC, doc_id NULLS LAST")).df()
    as_rows = lambda d: sorted(d[sorted(d.columns)].astype(object).where(d[sorted(d.columns)].notna(), None).apply(tuple, axis=1).map(str))
    got["doc_id"], got["keep_id"] = got["doc_id"].astype("Int64"), got["keep_id"].astype("Int64")
    want["keep_id"], want["doc_id"] = want["keep_id"].astype("Int64"), want["doc_id"].astype("Int64")
    assert as_rows(got) == as_rows(want)
    norm = lambda t: "".join((t or "").split())
    assert sorted(map(norm, (r["text"] for r in exact_dedup.exact_dedup(table(spark, rows)).collect()))) == sorted({norm(t) for _, t in rows})


def test_near_keeps_one_row_of_each_component(spark, rows):
    docs = table(spark, [r for r in rows if r[0] is not None])
    # An id with several texts may stand for several components.
    near, similar = simhash.near_rows(docs, "doc_id", "text", 3), simhash.similar_rows(docs, "doc_id", "text", 5, 0.8)
    for dedup, found in ((simhash.near_dedup, near), (simhash.similar_dedup, similar)):
        assert dedup(docs).count() == found.select("component_id", "component_sig").distinct().count()
    assert simhash.near_dedup(table(spark, [(1, "t"), (1, "t"), (2, "t")])).count() == 1


def test_clashing_names(spark, rows):
    taken = sorted({*quality.ADDED, *mixing.ADDED} - {"n_chars"})
    docs = table(spark, rows).selectExpr("*", *[f"doc_id * 2 AS {c}" for c in taken], "'a' AS anchor", "'b' AS fp", "'c' AS sig", "'d' AS starts", "'e' AS row")
    for stage in (corpus_pipeline.quality_rules, corpus_pipeline.drop_copies, corpus_pipeline.drop_near_copies, corpus_pipeline.mix_sources):
        out = stage(spark, docs, "")
        assert out.columns == docs.columns
        assert all(r["n_words"] == (None if r["doc_id"] is None else 2 * r["doc_id"]) for r in out.collect())
    for f in (window_index.removed_words, suffix_dedup.removed_bytes, exact_dedup.exact_groups, simhash.near_components, quality.quality_cascade, mixing.calibrated):
        assert f(docs).count() == len(rows)


def test_stages_over_empty_and_null_tables(spark):
    for docs in (table(spark, []), table(spark, [(None, None), (None, None)])):
        for name, stage in corpus_pipeline.STAGES:
            assert stage(spark, docs, "").count() <= 2, name


def test_language_is_a_function_of_the_text(spark):
    r = random.Random(3)
    en, de = ["the", "that", "with", "have"], ["der", "nicht", "und", "über"]
    rows = [(i, " ".join(r.choices(en if i % 2 else de, k=r.randint(1, 40))), "en" if i % 2 else "de", "s", 0) for i in range(120)]
    rows += [(None, "the der", "en", "s", 0), (3, "und", "de", "s", 0), (3, "und", "de", "s", 0), (200, "", "en", "s", 0), (201, None, None, None, None)]
    one, two = spark.createDataFrame(rows, SCHEMA).repartition(1), spark.createDataFrame(rows[::-1], SCHEMA).repartition(5)
    a, b = langid.fit(one), langid.fit(two)
    assert a.langs == b.langs and np.array_equal(a.centroids, b.centroids) and np.array_equal(a.idf, b.idf)
    key = lambda d, m: sorted(map(str, (tuple(x) for x in langid.predict(d, m).collect())))
    assert key(one, a) == key(two, a) and len(key(one, a)) == len(rows)
    assert langid.predict(table(spark, []), a).count() == 0

    def nearest(text):  # plain loops: hashed n-grams, TF-IDF, cosine with every centroid
        low, counts = f"  {text.lower()}  ", Counter()
        for n in range(1, 4):
            for k in range(len(low) - n + 1):
                x = 0
                for m, ch in enumerate(low[k : k + n]):
                    x = (x + ord(ch) + m + 1) * 2654435761 % 2**32
                    x ^= x >> 15
                counts[x >> 20] += 1
        v = {g: np.log(1 + c) * a.idf[g] for g, c in counts.items()}
        size = np.sqrt(sum(x * x for x in v.values()))
        sims = [sum(x * c[g] for g, x in v.items()) / size for c in a.centroids]
        return a.langs[int(np.argmax(sims))], max(sims)

    for x in langid.predict(one, a).collect():
        text = next((t for i, t, *_ in rows if i == x["doc_id"]), None)
        if x["doc_id"] not in (None, 3) and text:
            lang, score = nearest(text)
            assert x["lang_pred"] == lang and x["score"] == pytest.approx(min(1, max(0, score)), abs=1e-6)


def clause_kinds(text):
    """Each match of each clause by looking back word by word: reported, negated within three words, aimed."""
    found, clause = Counter(), []

    def close():
        kinds = set()
        for k, w in enumerate(clause):
            if w in toxicity.INSULTS or w in toxicity.THREATS:
                before = clause[:k]
                kinds.add(8 * (w not in toxicity.INSULTS) + 4 * any(x in toxicity.REPORTS for x in before) + 2 * any(x in toxicity.NEGATIONS for x in before[-3:]) + any(x in toxicity.TARGETS for x in before))
        found.update(kinds)
        clause.clear()

    for token in text.lower().split():
        clause.append(toxicity.EDGE.sub("", token))
        if token[-1] in ".!?;:":
            close()
    close()
    return np.array([found[k] for k in range(16)], dtype=float)


def test_toxicity_scores_are_brute_force_scores(spark):
    r = random.Random(6)
    pool = [*sorted(toxicity.INSULTS)[:4], "kill", "hurt", "you", "they", "not", "never", "said", "wrote", "house", "tree", "blue", "river", "stone"]
    texts = [" ".join(w + r.choice(["", "", "", ".", "!", ","]) for w in r.choices(pool, k=r.randint(0, 30))) for _ in range(150)] + [None, ""]
    model = toxicity.Model()
    docs = table(spark, [(k % 100, t) for k, t in enumerate(texts)] + [(None, "you idiot")])
    got = sorted((x["doc_id"] is None, x["doc_id"] or 0, round(x["score"], 12)) for x in toxicity.score(docs, model).collect())
    brute = lambda t: 1 / (1 + np.exp(-np.clip(toxicity.features(clause_kinds(t or "")) @ model.weights, -30, 30)))
    want = sorted([(False, k % 100, round(brute(t), 12)) for k, t in enumerate(texts)] + [(True, 0, round(brute("you idiot"), 12))])
    assert all(a[:2] == b[:2] and a[2] == pytest.approx(b[2], abs=1e-9) for a, b in zip(got, want)) and len(got) == len(want)
    assert toxicity.score(table(spark, []), model).count() == 0


def test_toxicity_fit_does_not_depend_on_arrival(spark):
    r = random.Random(2)
    rows = [(k, " ".join(r.choices(["red", "green", "house"], k=20)) + (f" you zonk{k % 3}." if k % 4 == 0 else "."), "en", "s", 0) for k in range(120)]
    labels = spark.createDataFrame([(k, int(k % 4 == 0)) for k in range(120)], "doc_id long, toxic int")
    a = toxicity.fit(spark.createDataFrame(rows, SCHEMA).repartition(1), labels)
    b = toxicity.fit(spark.createDataFrame(rows[::-1], SCHEMA).repartition(6), labels.repartition(3))
    assert (a.insults, a.stems) == (b.insults, b.stems) and np.array_equal(a.weights, b.weights)


def test_kept_trees_take_edits(spark, rows):
    try:
        ranks = edit_counts.load_ranks("/opt/tokenizers/byte_bpe_50k.tiktoken")
    except OSError:
        pytest.skip("no vocabulary here")
    from pyspark.sql import functions as F

    enc = edit_counts.encoding(ranks)
    trees = edit_counts.plant(table(spark, rows), ranks)
    script = F.array(F.struct(F.lit(4).alias("at"), F.lit(3).alias("cut"), F.lit("new words").alias("put")), F.lit(None))
    once = edit_counts.edit_trees(trees, script, ranks)
    twice = edit_counts.edit_trees(once.select("doc_id", "n_chars", "leaves", "tokens"), script, ranks)

    def edited(t):
        t = t or ""
        return t[:4] + "new words" + t[7:]

    for out, want in ((once, [edited(t) for _, t in rows]), (twice, [edited(edited(t)) for _, t in rows])):
        got = sorted(("".join(x["leaves"]), x["n_tokens"], x["n_chars"]) for x in out.collect())
        assert got == sorted((t, len(enc.encode_ordinary(t)), len(t)) for t in want)
    still = edit_counts.edit_trees(trees, F.lit(None).cast("array<struct<at:int,cut:int,put:string>>"), ranks)
    assert all(x["n_reencoded_chars"] == 0 and x["n_tokens"] == x["n_tokens_before"] for x in still.collect())
    assert edit_counts.edited_counts(table(spark, []), edit_counts.sample_script(F.col("n_chars")), ranks).count() == 0
    assert edit_counts.edited_counts(table(spark, rows), edit_counts.sample_script(F.col("n_chars")), ranks).count() == len(rows)


def test_pieces_over_the_table(spark, rows):
    chars = sorted({c for _, t in rows for c in t or ""} - {" "})
    names = [f"<0x{b:02X}>" for b in range(256)] + ["▁", *chars]
    v = pieces.Vocabulary(names, [0.0] * 256 + [-1.0] * (len(chars) + 1), ["byte"] * 256 + ["piece"] * (len(chars) + 1))
    got = pieces.encode_documents(table(spark, rows), v).collect()
    assert len(got) == len(rows) and all(r["round_trip"] for r in got)
    for r in got:
        assert r["doc_id"] is None or v.decode(r["token_ids"]) in [t or "" for i, t in rows if i == r["doc_id"]]
    assert pieces.encode_documents(table(spark, []), v).count() == 0
    # What a worker keeps is a bound on memory, not a part of the answer.
    texts = [t for _, t in rows]
    edges, ids = v.encode(texts)
    for text, a, b in zip(texts, edges, edges[1:]):
        v.forget()
        assert v.encode([text])[1].tolist() == ids[a:b].tolist()


def test_quality_order_is_measured(spark, rows):
    costly = quality.Rule("costly", quality.F.regexp_count("q_text", quality.F.lit("(a|b)+(c|d)+e?.{3,9}e")) < 0)
    cheap = quality.Rule("cheap", quality.F.col("n_words") > 40)
    docs = table(spark, [(k, f"{t} {k}") for k, (_, t) in enumerate(rows * 20) if t])
    counted = docs.select("text")
    got = quality.measure(counted, [costly, cheap])
    assert [m.rule.name for m in got] == ["cheap", "costly"] and got[0].selectivity > 0
    assert quality.quality_cascade(table(spark, [(None, None), (None, "x")])).count() == 2
