"""The pipeline as a whole against SQL for its rules, copies and mix, and brute force for near copies."""

import duckdb
import numpy as np
import pandas as pd
import xxhash

import corpus_pipeline
from inferguard.llm import simhash
from inferguard.llm.common import WORDS
from inferguard.llm.queries import EXACT_SQL, QUALITY_SQL, rake_sql

SF = "/root/testdata/sf0.001"


def near_survivors(rows):
    """Ids that are the least of their group of fingerprints at most three bits apart."""
    prints = {}
    for i, text in rows:
        w = WORDS.findall((text or "").translate(simhash.LOWER))
        grams = [" ".join(w[k : k + 3]) for k in range(max(1, len(w) - 2))] if w else []
        bits = np.zeros(64, dtype=int)
        for g in grams:
            h = xxhash.xxh64_intdigest(g, 42)
            bits += [h >> b & 1 for b in range(64)]
        prints[i] = sum(1 << b for b in range(64) if 2 * bits[b] > len(grams))
    root = {i: i for i in prints}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(prints)
    for i in ids:
        for j in ids:
            if i < j and (prints[i] ^ prints[j]).bit_count() <= 3:
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return [i for i in ids if find(i) == i]


def test_whole_pipeline(spark):
    con = duckdb.connect()
    con.execute(f"CREATE TABLE documents AS SELECT * FROM '{SF}/documents.parquet'")

    def keep(ids):
        con.register("held", ids)
        con.execute("CREATE OR REPLACE TABLE documents AS SELECT * FROM documents WHERE doc_id IN (SELECT doc_id FROM held)")

    total = con.execute("SELECT count(*) FROM documents").fetchone()[0]
    for sql in (QUALITY_SQL, EXACT_SQL):
        keep(con.execute(f"SELECT doc_id FROM ({sql}) WHERE kept").df())
    rows = con.execute("SELECT doc_id, text FROM documents").fetchall()
    assert 0 < len(rows) < total
    keep(pd.DataFrame({"doc_id": near_survivors(rows)}))
    expected = {r[0] for r in con.execute(f"WITH {rake_sql('documents')} SELECT doc_id FROM mixed").fetchall()}
    got = corpus_pipeline.run(spark, SF).select("doc_id", "round_trip").collect()
    assert len(got) == len(expected) and {r["doc_id"] for r in got} == expected and all(r["round_trip"] for r in got)
