"""Each stage of the pipeline against brute force over its own input."""

from collections import Counter

import corpus_pipeline
from latticecube.llm import quality
from tests.llm import test_operators as brute

SF = "/root/testdata/sf0.001"


def test_stages_and_run(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, seen = docs.columns, {}
    for i, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, SF).write.parquet(f"file://{tmp_path}/{name}")
        seen[name] = (docs, docs := spark.read.parquet(f"file://{tmp_path}/{name}"))
        assert i == len(corpus_pipeline.STAGES) - 1 or docs.columns == columns
    rows = lambda df: [(r["doc_id"], r["text"]) for r in df.collect()]
    marks = {r["doc_id"]: r["predicted"] for r in quality.op6_quality(spark, SF).collect()}
    assert sorted(i for i, _ in rows(seen["quality"][1])) == sorted(i for i, p in marks.items() if p)
    assert Counter(i for i, _ in rows(seen["exact"][1])) == Counter(x[0] for x in brute.exact_brute(rows(seen["exact"][0])) if x[3])
    assert Counter(i for i, _ in rows(seen["near"][1])) == Counter(x[0] for x in brute.near_brute(rows(seen["near"][0])) if x[3])
    left = brute.passages_brute(rows(seen["passages"][0]), 50)
    after = {i: t for i, t in rows(seen["passages"][1])}
    assert {i: len((after[i] or "").split()) for i, *_ in left} == {i: n - gone for i, n, gone, _ in left}
    brute.packed_ok(seen["packing"][1].collect(), rows(seen["packing"][0]))
    assert Counter(tuple(r)[:5] for r in corpus_pipeline.run(spark, SF).collect()) == Counter(tuple(r)[:5] for r in seen["packing"][1].collect())
