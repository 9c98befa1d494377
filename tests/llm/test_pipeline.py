"""The pipeline: each stage's decision on its own input, against the operators and plain checks."""

import corpus_pipeline as pipe
from phonospark.llm import decontaminate as dec

DIR = "/root/testdata/sf0.001"


def test_stages_and_result(spark):
    assert [n for n, _ in pipe.STAGES] == ["toxicity", "simhash_near_dedup", "benchmark_decontamination", "secret_scans", "sentencepiece"] and pipe.ORACLE_SQL is None
    docs = spark.read.parquet(f"{DIR}/documents.parquet")
    before = {r.doc_id: r.text for r in docs.collect()}
    out = pipe.run(spark, DIR).collect()
    ids = [r.doc_id for r in out]
    assert len(ids) == len(set(ids)) and set(ids) <= set(before) and len(ids) > len(before) / 3
    assert len({before[i] for i in ids}) == len(ids), "exact copies stay once"
    kept = docs.filter(docs.doc_id.isin(ids)).select("doc_id", "text")
    assert not any(r.contaminated for r in dec.report(kept, spark.read.parquet(f"{DIR}/benchmark.parquet")).collect())


def test_rows_without_or_with_one_id_stay(spark):
    base = [" ".join(f"{c}{i}" for i in range(30)) for c in "abcde"]
    rows = [(1, base[0]), (5, base[0]), (5, base[1]), (7, base[2]), (7, base[3]), (None, base[4]), (None, "another text altogether " * 8)]
    docs = spark.createDataFrame([(d, t, "en", "s", len(t), 1) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long, _gone int")
    kept = pipe.near_duplicates_out(spark, docs, DIR).collect()
    assert sorted(((r.doc_id, r.text) for r in kept), key=str) == sorted([rows[0], *rows[2:]], key=str)
