"""The pipeline against a brute-force version of its stages."""

import importlib.util
from pathlib import Path

import numpy as np

spec = importlib.util.spec_from_file_location("corpus_pipeline", Path(__file__).parents[2] / "corpus_pipeline.py")
corpus_pipeline = importlib.util.module_from_spec(spec)
spec.loader.exec_module(corpus_pipeline)

SF = "/root/testdata/sf0.001"


def test_stages_keep_columns_and_take_effect(spark):
    from tests.llm.test_llm_operators import base_by_brute_force, classes_by_brute_force, library

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, at = docs.columns, docs
    kept = []
    for _, stage in corpus_pipeline.STAGES[:-1]:
        at = stage(spark, at, SF)
        assert at.columns == columns
        kept.append({r["doc_id"]: r["text"] for r in at.collect()})
    language, exact, near, private = kept
    assert len(language) >= docs.count() - 2
    last = {}
    for i, t in language.items():
        low = "".join(c.lower() if "A" <= c <= "Z" else c for c in t)
        last[low] = max(i, last.get(low, -1))
    assert set(exact) == set(last.values())
    ids = sorted(exact)
    roots = classes_by_brute_force([exact[i] for i in ids])
    assert set(near) == {ids[r] for r in roots}
    assert set(private) == set(near)
    for i, t in private.items():
        spans = base_by_brute_force(near[i])
        assert (t == near[i]) or spans
        assert not base_by_brute_force(t)
    packed = corpus_pipeline.STAGES[-1][1](spark, at, SF).collect()
    t = library("word_bpe_49k.json")
    for i, text in list(private.items())[:40]:
        assert sum(r["length"] for r in packed if r["doc_id"] == i) == len(t.encode(text, add_special_tokens=False).ids) + 1
    assert np.unique([r["sequence_id"] for r in packed]).size < len(packed)
