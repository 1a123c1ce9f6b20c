"""Nulls, ties, repeated rows, clashing columns, hot groups and long texts for each corpus operator."""

import hashlib
import math
import random
import re
from collections import Counter

import pytest
from kroutes.llm import arrays, chat, exact_dedup, fingerprints, langid, near_dedup, packing, pii, quality, queries, url_filters
from kroutes.plans.lineage import Scratch
from pyspark.sql import functions as F

from tests.llm.test_llm_operators import DOCS, base_by_brute_force, classes_by_brute_force, frame, judged

OWN = ("_sha", "_keep", "_digest", "_times", "_d", "_k", "own", "sha", "digest", "keep_id", "base", "terms", "spans", "gone", "key", "part", "len", "head", "a.b", "x`y")


def crowded(df):
    """The frame with columns whose names operators might use themselves."""
    for c in OWN:
        df = df.withColumn(c, F.lit(f"mine:{c}"))
    return df


def undisturbed(df, columns):
    assert df.columns == columns
    for r in df.collect():
        assert all(r[c] == f"mine:{c}" for c in OWN)


def test_scan_over_long_arrays(spark):
    values = [random.Random(3).randrange(-5, 50) for _ in range(2000)]
    df = spark.createDataFrame([(values[:n],) for n in (0, 1, 255, 256, 257, 512, 2000)], "v array<int>")
    for v, s, m in df.select("v", arrays.scan(F.col("v"), 0, lambda a, b: a + b), arrays.scan(F.col("v"), -9, lambda a, b: F.greatest(a, b))).collect():
        assert s == [sum(v[:i]) for i in range(len(v))]
        assert m == [max([-9, *v[:i]]) for i in range(len(v))]


def test_pieces_of_long_texts(spark):
    text = "aé漢😀" * 5000
    cut = [(0, 0), (0, 5), (4090, 4100), (4096, 8192), (0, 20000), (19999, 20000), (100, 12345)]
    df = spark.createDataFrame([(text, a, b) for a, b in cut], "t string, a long, b long")
    got = df.select("a", "b", arrays.let(arrays.chunked(F.col("t")), lambda c: arrays.between(c, F.col("a"), F.col("b"))).alias("x")).collect()
    assert all(r["x"] == text[r["a"] : r["b"]] for r in got)


# --- URL filters


@pytest.mark.parametrize("limit", [8, 8 << 20])
def test_lists_over_the_literal_bound_are_joined(spark, monkeypatch, limit):
    monkeypatch.setattr(url_filters, "small_enough", lambda n, size: n * size <= limit)
    names = [*queries.BLOCKED_HOSTS, *(f"h{i}.example.org" for i in range(300))]
    hosts = ["a.h7.example.org", "h300.example.org", "h299.example.org", "x.com", "example.com", "b.cheap-pills.example.net", "H1.example.org"]
    urls = [f"http://{h}{p}" for h in hosts for p in ("", "/en/", "/en/7", "/es/")] + [None, "no"] + ["http://h5.example.org/q"] * 50
    pages = spark.createDataFrame([(i // 2 or None, u) for i, u in enumerate(urls)], "page_id long, url string").withColumn("host", F.lit("mine")).withColumn("key", F.lit(1))
    listed = spark.createDataFrame([(x,) for x in names], "key string")
    columns = ("page_id", "host", "path", "rule", "verdict", "listed_key")
    plain, joined = (Counter(tuple(r) for r in url_filters.judge(spark, pages, queries.URL_RULES, x, most_bits=bits).select(*columns).collect()) for x, bits in ((names, 1 << 22), (listed, 64)))
    assert plain == joined and sum(plain.values()) == len(urls)
    monkeypatch.setattr(queries, "BLOCKED_HOSTS", names)
    assert Counter(x[1:5] for x in plain.elements()) == Counter(judged(urls))


# --- fingerprints


def test_edited_texts_with_outlying_and_null_ids(spark):
    ids = [*range(1, 400), 10**15, -(10**15), 10**15 + 1, None]
    texts = {i: f"text number {i} " * (3 + (i or 0) % 5) for i in ids}
    docs = spark.createDataFrame([(i, texts[i]) for i in ids], "doc_id long, text string")
    got = {r["doc_id"]: r for r in fingerprints.edited_fingerprints(docs.withColumn("next", F.lit(1)), rows_per_range=20).collect()}
    order = [*sorted((i for i in ids if i is not None), reverse=True), None]
    for i, after in zip(order, [*order[1:], order[0]], strict=True):
        half = len(texts[i]) // 2
        assert got[i]["edited_sha256"] == hashlib.sha256((texts[i][: len(texts[i]) - half] + texts[after][:half]).encode()).hexdigest()
    cuts = docs.where("doc_id is not null").agg(F.percentile_approx("doc_id", [i / 20 for i in range(1, 20)], 10_000)).first()[0]
    counts = docs.groupBy(fingerprints._range_of(F.col("doc_id"), sorted(set(cuts)))).count().collect()
    assert max(r["count"] for r in counts) < 45


# --- exact dedup


def test_exact_dedup_keeps_foreign_columns_and_null_ids(spark):
    docs = crowded(spark.createDataFrame([(1, "x"), (2, "X"), (None, "x"), (None, "lone"), (3, None), (4, ""), (2, "X")], "doc_id long, text string"))
    kept = exact_dedup.drop_copies(docs)
    undisturbed(kept, docs.columns)
    assert sorted((r["doc_id"], r["text"]) for r in kept.where("doc_id is not null").collect()) == [(2, "X"), (4, "")]
    assert [r["text"] for r in kept.where("doc_id is null").collect()] == ["lone"]
    got = Counter((r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in exact_dedup.exact_duplicates(docs).collect())
    assert got == Counter({(1, 2, 4, False): 1, (2, 2, 4, True): 2, (None, 2, 4, False): 1, (None, None, 1, True): 1, (3, 4, 2, False): 1, (4, 4, 2, True): 1})


def test_exact_dedup_with_a_hot_group_beyond_the_broadcast_bound(spark, monkeypatch):
    docs = frame(spark, ["same"] * 700 + [f"t{i % 900}" for i in range(1500)])
    want = {tuple(r) for r in exact_dedup.exact_duplicates(docs).collect()}
    monkeypatch.setattr(exact_dedup, "small_enough", lambda n, size: False)
    assert {tuple(r) for r in exact_dedup.exact_duplicates(docs).collect()} == want
    assert exact_dedup.drop_copies(docs).count() == 901


# --- near dedup


def repeated_passages(times, pairs=40, seed=11):
    """Pairs of texts of set Jaccard 0.83, one of which repeats a part many times."""
    rng = random.Random(seed)
    word = lambda: f"v{rng.randrange(10**6)}"
    out = []
    for _ in range(pairs):
        w = [word() for _ in range(99)]
        own = w[:94] + [word() for _ in range(5)]
        out += [" ".join(w), " ".join(own + own[:50] * times)]
    return out


@pytest.mark.parametrize("times", [0, 20, 200])
def test_near_dedup_recall_with_repeated_passages(spark, times):
    texts = repeated_passages(times)
    want = classes_by_brute_force(texts)
    got = {r["doc_id"]: r["class_id"] for r in near_dedup.near_duplicates(frame(spark, texts)).collect()}
    linked = [i for i in range(1, len(texts), 2) if want[i] == want[i - 1]]
    assert sum(got[i] == got[i - 1] for i in linked) >= 0.95 * len(linked) and len(linked) > 10


def test_a_bucket_of_six_thousand_rows_with_three_classes(spark):
    rng = random.Random(4)
    common = [f"c{j}" for j in range(100)]
    texts = []
    for i in range(6000):
        kind = i % 3
        body = list(common)
        for j in range(25 * kind, 25 * kind + 25):  # classes differ in a quarter of the words, members in one
            body[j] = f"k{kind}x{j}"
        body[75 + rng.randrange(25)] = f"m{i}"
        texts.append(" ".join(body))
    docs = frame(spark, texts)
    nodes = near_dedup.signed(docs).select(F.col("doc_id").alias("node"), F.array(F.lit(-1).cast("long"), *[(F.col("doc_id") * 100 + b).cast("long") for b in range(1, near_dedup.BANDS)]).alias("bands"), "registers")
    scratch = Scratch(spark, "three-classes")
    label = {r["node"]: r["class"] for r in near_dedup.components(near_dedup.links(docs, nodes, scratch), scratch).collect()}
    assert Counter(label.get(i, i) for i in range(6000)) == {0: 2000, 1: 2000, 2: 2000}


def test_near_dedup_keeps_foreign_columns_null_ids_and_repeats(spark):
    a = " ".join(f"w{i}" for i in range(60))
    rows = [(1, a), (2, a + " end"), (None, a), (None, a), (3, "other text of five words"), (3, "other text of five words"), (4, None), (5, "")]
    docs = crowded(spark.createDataFrame(rows, "doc_id long, text string"))
    got = Counter(tuple(r) for r in near_dedup.near_duplicates(docs).collect())
    assert got == Counter({(1, 1, 1, 2, True): 1, (2, 1, 1, 2, False): 1, (None, None, 0, 1, True): 2, (3, 3, 0, 1, True): 2, (4, 4, 0, 2, True): 1, (5, 4, 0, 2, False): 1})
    kept = near_dedup.drop_near_copies(docs)
    undisturbed(kept, docs.columns)
    assert Counter(r["doc_id"] for r in kept.collect()) == {1: 1, None: 2, 3: 1, 4: 1}


def test_a_hot_leader_is_spread(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "SPREAD_ROWS", 4)
    a = [f"w{i}" for i in range(60)]
    docs = frame(spark, [" ".join([*a, f"e{i}"]) for i in range(40)] + ["something else entirely of words"])
    pairs = spark.createDataFrame([(i, 0) for i in range(1, 41)], "member long, leader long")
    scratch = Scratch(spark, "hot-leader")
    got = {(r["member"], r["alike"]) for r in near_dedup.verified(near_dedup.plain_texts(docs, scratch), pairs, 40, scratch, 0.8).collect()}
    assert got == {(i, i < 40) for i in range(1, 41)}


# --- chat


def tree(spark, rows):
    return spark.createDataFrame(rows, "root string, node long, parent long, role string, text string, score double")


def test_reply_tree_cycles_and_repeated_nodes(spark):
    rows = [("r", 1, 3, "user", "one", 0.0), ("r", 2, 1, "assistant", "two", 0.0), ("r", 3, 2, "user", "three", 0.0), ("r", 4, 3, "assistant", "four", 0.0), ("s", 7, 7, "user", "self", 1.0), ("t", 8, 99, "user", "orphan", 1.0)]
    best = {r["root"]: [t["text"] for t in r["turns"]] for r in chat.best_paths(tree(spark, rows + rows[:3])).collect()}
    assert best == {"r": ["one", "two", "three", "four"], "s": ["self"], "t": ["orphan"]}
    assert chat.best_paths(tree(spark, [])).count() == 0


def test_wide_reply_trees_rank_their_branches(spark):
    rng = random.Random(2)
    rows, children = [("r", 0, None, "user", "t0", 0.0)], {}
    for i in range(1, 60):
        up = rng.randrange(i)
        children.setdefault(up, []).append(i)
        rows.append(("r", i, up, rng.choice(["user", "assistant"]), f"t{i}", float(rng.randrange(9))))

    def ways(at, path):
        path = [*path, at]
        return [path] if at not in children else [w for c in children[at] for w in ways(c, path)]

    score = {r[1]: r[5] for r in rows}
    want = sorted(ways(0, []), key=lambda w: (-sum(score[n] for n in w) / len(w), w[-1]))[:7]
    got = {r["branch"]: [t["text"] for t in r["turns"]] for r in chat.best_paths(tree(spark, rows), branches=7).collect()}
    assert [got[i + 1] for i in range(7)] == [[f"t{n}" for n in w] for w in want]


def test_chat_null_conversation_and_long_ones(spark):
    told = [(None, 0, "user", "a"), (None, 1, "assistant", "b"), (1, None, "assistant", "first"), (1, 0, "user", None)] + [(2, i, "assistant" if i % 2 else "user", f"t{i} \\ </turn>" * 20) for i in range(700)]
    table = spark.createDataFrame(told, "conv_id long, turn long, role string, text string").withColumn("root", F.lit(5))
    got = {r["conv_id"]: r for r in chat.conversation_digests(table).collect()}
    assert set(got) == {None, 1, 2} and got[None]["n_turns"] == 2 and got[None]["loss_chars"] == 1
    assert got[1]["turns_sha256"] == hashlib.sha256(b"assistant\nfirst\nuser\n\n").hexdigest()
    learned = "".join(x for c, _, r, x in told if c == 2 and r == "assistant")
    assert got[2]["loss_sha256"] == hashlib.sha256(learned.encode()).hexdigest() and got[2]["n_turns"] == 700


# --- personal data


def test_pii_many_matches_in_long_texts(spark):
    rng = random.Random(6)
    parts = ["me@x.org", "10.0.0.1", "4111 1111 1111 1111", "+1 (988) 555-2485", "words", "é漢", "12", "1.2", "999"]
    texts = [" ".join(rng.choice(parts) for _ in range(n)) for n in (0, 5, 300, 6000)]
    got = {r["doc_id"]: r for r in pii.span_digests(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        assert got[i]["base_sha256"] == hashlib.sha256(",".join(base_by_brute_force(t)).encode()).hexdigest()
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        out, at = [], 0
        for s in base_by_brute_force(t):
            kind, a, b = s.split(":")
            if int(a) >= at:
                out += [t[at : int(a)], f"[{kind.upper()}]"]
            at = max(at, int(b))
        assert clean[i] == "".join([*out, t[at:]])


def test_pii_keeps_foreign_columns_null_ids_and_repeats(spark):
    rows = [(1, "write to me@x.org"), (1, "write to me@x.org"), (None, "call +1 (988) 555-2485"), (2, None), (3, "")]
    docs = crowded(spark.createDataFrame(rows, "doc_id long, text string"))
    clean = pii.sanitise(docs)
    undisturbed(clean, docs.columns)
    assert Counter((r["doc_id"], r["text"]) for r in clean.collect()).keys() >= {(2, None), (3, "")}
    assert clean.where("text like '%me@x%' or text like '%988%'").count() == 0 and clean.count() == 5
    assert pii.span_digests(docs).count() == 5


# --- quality, language, packing


def test_models_and_packing_take_repeats_null_ids_and_foreign_columns(spark):
    rows = [(None, "some plain words here.\nAnd more of them."), (1, "x y z"), (1, "x y z"), (2, None)]
    docs = crowded(spark.createDataFrame(rows, "doc_id long, text string").withColumn("lang", F.lit("en")))
    assert quality.quality_scores(docs).count() == 4
    assert langid.languages(docs).count() == 4
    undisturbed(langid.keep_accepted(docs), docs.columns)
    packed = packing.pack(docs, queries.tokenizer_file("word_bpe_49k.json")).collect()
    assert Counter(r["doc_id"] for r in packed) == {None: 1, 1: 2, 2: 1}


def test_samples_hold_no_text_over_the_bound(spark, monkeypatch):
    monkeypatch.setattr(langid, "TRAIN_BYTES", 50)
    seen = []
    monkeypatch.setattr(langid, "fit", lambda texts, langs: seen.extend(texts))
    langid.train(frame(spark, ["short text", "long " * 100, None]))
    assert seen == ["short text"]


def test_groups_of_pieces_are_bounded(spark):
    docs = frame(spark, ["many words " * 20000, *(["few words"] * 50)])
    got = packing.pack(docs, queries.tokenizer_file("word_bpe_49k.json"), capacity=64, group=100).collect()
    groups = Counter(r["sequence_id"] >> 32 for r in got)
    assert len(got) > 600 and max(groups.values()) < 200
