"""Classes of shared shingles against brute force, and what their deal writes."""

import hashlib
import re

import numpy as np
from kroutes.sources import shingles

WORDS = "a b c d e f g h"
TEXTS = [
    (1, WORDS), (2, f" {WORDS.upper()}"), (3, f"{WORDS}\t"), (4, "a\nb\x0bc  d e f g x"), (5, "a b c d"), (6, ""), (7, None), (-9, "x a b c d e"),
    (8, "a a a a a a a"), (1 << 40, "a b c d e f Ä ä"), (None, "a a a a a y"), (10, "a b c d e f g ä ä "), (11, " \t "), (12, "lone words that no other text has"),
]


def brute(texts):
    held, own = {}, {}
    for i, text in texts:
        t = re.split(r"[ \t\n\x0b\f\r]+", (text or "").lower())
        own[i] = {int.from_bytes(hashlib.md5(" ".join(t[j : j + 5]).encode()).digest()[:6], "big") for j in range(len(t) - 4)}
        for x in own[i]:
            held.setdefault(x, set()).add(i)
    classes = {}
    for x, s in held.items():
        if len(s) > 1:
            classes.setdefault(frozenset(s), []).append(x)
    return sorted((i, len(own[i]), min(c), len(c)) for s, c in classes.items() for i in s if i is not None)


def test_classes_equal_brute_force(spark):
    docs = spark.createDataFrame(TEXTS, "doc_id long, text string").repartition(3)
    want = brute(TEXTS)
    assert len(want) > 10 and sorted(map(tuple, shingles.shared_classes(docs).collect())) == want


def test_a_digest_is_dealt_in_few_bytes():
    """Rows of digest, count and two hashes took 28 bytes a digest and more, several times over; the deal writes it once."""
    rng = np.random.default_rng(1)
    values = [np.unique(rng.integers(0, 1 << 48, 400)) for _ in range(500)]
    rows = list(shingles._dealt(list(range(1000, 1500)), values, 16))
    total = sum(map(len, values))
    assert sum(len(r["ids"]) + len(r["digests"]) for r in rows if not r["total"]) <= 8 * total
    back = {}
    for r in rows:
        ids = shingles._ids(r["first"], r["wide"], r["ids"])
        if r["total"]:
            assert dict(zip(ids.tolist(), np.frombuffer(r["digests"], np.int64).tolist(), strict=True)) == {1000 + i: len(v) for i, v in enumerate(values)}
        else:
            for i, x in zip(ids.tolist(), shingles._value(np.frombuffer(r["digests"], np.uint8).reshape(-1, 6)).tolist(), strict=True):
                back.setdefault(i, []).append(x)
    assert {i - 1000: sorted(v) for i, v in back.items()} == {i: v.tolist() for i, v in enumerate(values)}


def test_texts_are_hashed_once(spark, tmp_path):
    """The graph's links are kept: validating and reading the edges does not hash the texts again."""
    from kroutes.operators.graph import validate_graph
    from kroutes.sources import graphs

    spark.createDataFrame([(i, t, "en") for i, t in TEXTS], "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    g = graphs.near_documents(spark, str(tmp_path))
    assert "MapInArrow" not in g.edges._jdf.queryExecution().toString()
    assert validate_graph(g.edges).count() == 2 * len(brute(TEXTS))
