"""The corpus operators against brute force, exact round trips and held-out accuracy, on small fixtures."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from kroutes.llm import bpe, chat, exact_dedup, fingerprints, langid, near_dedup, packing, pii, quality, queries, textkit, url_filters
from kroutes.plans.lineage import Scratch
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ODD = ["", None, "a", "!!!", "Ünïcode ﬁ 漢字 \u00a0 x", "x" * 5000, "word " * 3000, "\\ </turn> ### <|endoftext|> hi", "İstanbul e\u0301 ² ½ ª ×"]


def frame(spark, texts, lang="en"):
    return spark.createDataFrame([(i, t, lang, "s", len(t or "")) for i, t in enumerate(texts)], DOCS)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def rows(docs):
    return [(r["doc_id"], r["text"]) for r in docs.collect()]


def words_of(text):
    return re.findall(r"[^\W_]+", (text or "").lower())


def shingle_set(text):
    w = words_of(text)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())


# --- URL filters


def judged(urls):
    out = []
    for url in urls:
        m = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", url or "")
        host, path = (m[1], m[2]) if m else ("", "")
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
        fit = [(r, v) for v, r in queries.URL_RULES if (host == r.split("/")[0] or host.endswith("." + r.split("/")[0])) and path.startswith(r[r.index("/") :])]
        rule, verdict = max(fit, key=lambda x: len(x[0]), default=(None, None))
        listed = any(host == h or host.endswith("." + h) for h in queries.BLOCKED_HOSTS)
        out.append((host, path, rule, verdict or ("block" if listed else "allow")))
    return out


def test_url_rules(spark):
    hosts = ["example.com", "WWW.Example.COM", "a.b.example.net", "example.net", "com", "notexample.com", "x.org", "spam-farm.example.com", "m.cheap-pills.example.org", "", "a..com"]
    paths = ["", "/", "/en/", "/en/7", "/en/77?x#y", "/de/8", "/de/9", "/es/1", "/EN/7", "/en"]
    urls = [f"http://{h}{p}" for h in hosts for p in paths] + [None, "", "no scheme", "a://b://c.com/en/1", "x://y\nz.com/en/"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filters.judge(spark, pages, queries.URL_RULES, queries.BLOCKED_HOSTS).collect()}
    assert [got[i] for i in range(len(urls))] == judged(urls)


def test_cascade_is_exact_over_its_universe(spark):
    universe = spark.range(6000).select(F.concat(F.lit("k"), "id").alias("key"))
    listed = universe.where("pmod(xxhash64(key), 9) = 0")
    cascade = url_filters.build_cascade(listed, universe, 6000)
    assert len(cascade.levels) > 2
    assert universe.where(cascade.contains(F.col("key")) != (F.expr("pmod(xxhash64(key), 9) = 0"))).count() == 0


def test_empty_list_and_empty_pages(spark):
    pages = spark.createDataFrame([], "page_id long, url string")
    assert url_filters.judge(spark, pages, queries.URL_RULES, []).count() == 0
    one = spark.createDataFrame([(1, "http://a.com/en/")], "page_id long, url string")
    assert url_filters.judge(spark, one, [], []).first()["verdict"] == "allow"


# --- fingerprints


def test_edited_texts_and_likeness(spark, docs, rows):
    got = {r["doc_id"]: r for r in fingerprints.edited_fingerprints(docs, rows_per_range=30).collect()}
    order = sorted(rows, reverse=True)
    off = []
    for (i, text), (_, after) in zip(order, [*order[1:], order[0]]):
        half = len(text) // 2
        edited = text[: len(text) - half] + after[:half]
        assert got[i]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert got[i]["n_chars"] == len(text)
        a, b = shingle_set(text), shingle_set(edited)
        off.append(got[i]["near_edited"] - len(a & b) / len(a | b))
    assert abs(np.mean(off)) < 0.02 and np.std(off) < 0.06


def test_fingerprint_edges(spark):
    texts = [*ODD, "a b c d e", "a b c d e", "A, b! C d e"]
    got = [r["f"] for r in frame(spark, texts).orderBy("doc_id").select(fingerprints.fingerprint(F.col("text")).alias("f")).collect()]
    assert got[0] == got[1] == got[3] == "" and len(got[2]) == fingerprints.BINS
    assert got[-1] == got[-2] == got[-3]
    assert fingerprints.edited_fingerprints(frame(spark, [])).count() == 0
    assert fingerprints.edited_fingerprints(frame(spark, ["only one text"])).count() == 1
    twice = frame(spark, ["x y", "z"]).unionByName(frame(spark, ["x y", "z"])).withColumn("part", F.lit(1))
    assert fingerprints.edited_fingerprints(twice).count() == 4


# --- exact dedup


def test_exact_dedup(spark, rows):
    base = [t for _, t in rows] + ODD + ["", "A", "É", "é", rows[0][1].upper(), rows[0][1]]
    got = {r["doc_id"]: r for r in exact_dedup.exact_duplicates(frame(spark, base)).collect()}
    low = [re.sub("[A-Z]", lambda m: m[0].lower(), t or "") for t in base]
    last = {t: i for i, t in enumerate(low)}
    size = Counter(low)
    for i, t in enumerate(low):
        assert (got[i]["keep_id"], got[i]["group_size"], got[i]["kept"]) == (last[t], size[t], last[t] == i)
        assert got[i]["text_sha256"] == hashlib.sha256(t.encode()).hexdigest()
    kept = exact_dedup.drop_copies(frame(spark, base).withColumn("len", F.lit(1)))
    assert {r["doc_id"] for r in kept.collect()} == set(last.values())
    assert kept.columns[-1] == "len"


def test_exact_dedup_repeats_and_empty(spark):
    twice = frame(spark, ["x", "x", "y"]).unionByName(frame(spark, ["x", "x", "y"]))
    assert sorted(r["doc_id"] for r in exact_dedup.drop_copies(twice).collect()) == [1, 2]
    assert exact_dedup.exact_duplicates(frame(spark, [])).count() == 0


# --- near dedup


def variants(seed=1):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(4000)]
    out = []
    for _ in range(12):
        base = [rng.choice(vocabulary) for _ in range(rng.randint(60, 300))]
        out.append(" ".join(base))
        for _ in range(rng.randint(0, 6)):
            copy = list(base)
            for _ in range(rng.randint(1, max(1, len(base) // 60))):
                copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
            out.append(" ".join(copy))
    return out


def classes_by_brute_force(texts):
    sets = [shingle_set(t) for t in texts]
    parent = list(range(len(texts)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            same = (texts[i] or "") == (texts[j] or "") if not sets[i] or not sets[j] else len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])
            if same:
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    return [root(i) for i in range(len(texts))]


def test_near_dedup_matches_brute_force(spark, rows):
    texts = variants() + ODD + ["!!!", "a"] + [t for _, t in rows[:60]]
    got = {r["doc_id"]: r for r in near_dedup.near_duplicates(frame(spark, texts)).collect()}
    assert [got[i]["class_id"] for i in range(len(texts))] == classes_by_brute_force(texts)
    kept = {r["doc_id"] for r in near_dedup.drop_near_copies(frame(spark, texts)).collect()}
    assert kept == {r["class_id"] for r in got.values()}


def test_a_joined_member_still_meets_members_unlike_its_leader(spark):
    words = [f"w{i}" for i in range(124)]
    docs = frame(spark, [" ".join(words[10 * i : 10 * i + 104]) for i in range(3)])  # 0 ~ 1 and 1 ~ 2 at 0.818, 0 and 2 at 0.667
    alone = [(F.col("doc_id") * 100 + b).cast("long") for b in range(1, near_dedup.BANDS)]
    nodes = near_dedup.signed(docs).select(F.col("doc_id").alias("node"), F.array(F.lit(-1).cast("long"), *alone).alias("bands"), "registers")
    found = {tuple(sorted(r)) for r in near_dedup.links(docs, nodes, Scratch(spark, "one-bucket")).collect()}
    assert found == {(0, 1), (1, 2)}


def test_a_large_bucket_loses_no_pair(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "PART_ROWS", 8)
    rng = random.Random(9)
    texts = []
    for i in range(30):
        w = [f"u{i}x{j}" for j in range(104)]
        texts += [" ".join(w), " ".join([*w[rng.randrange(7, 11) :], *(f"z{i}x{j}" for j in range(2))])]
    copies = [f"k{j}" for j in range(110)]
    texts += [" ".join(copies[i % 7 : 100 + i % 7] + [f"e{i}"]) for i in range(25)]
    docs = frame(spark, texts)
    alone = [(F.col("doc_id") * 100 + b).cast("long") for b in range(1, near_dedup.BANDS)]
    nodes = near_dedup.signed(docs).select(F.col("doc_id").alias("node"), F.array(F.lit(-1).cast("long"), *alone).alias("bands"), "registers")
    found = near_dedup.components(near_dedup.links(docs, nodes, Scratch(spark, "large-bucket")), Scratch(spark, "large-bucket"))
    label = {r["node"]: r["class"] for r in found.collect()}
    assert [label.get(i, i) for i in range(len(texts))] == classes_by_brute_force(texts)


def test_near_copies_with_repeated_lines_meet(spark):
    rng = random.Random(5)
    texts = []
    for _ in range(40):
        w = [f"v{rng.randrange(10**6)}" for _ in range(99)]
        # 95 shingles, of which 27 lie in a line that the second text holds twenty times; set Jaccard 0.83
        own = w[:94] + [f"v{rng.randrange(10**6)}" for _ in range(5)]
        texts += [" ".join(w), " ".join(own + own[:31] * 20)]
    sets = [shingle_set(t) for t in texts]
    assert all(len(a & b) >= 0.8 * len(a | b) for a, b in zip(sets[::2], sets[1::2], strict=True))
    sig = {r["doc_id"]: r for r in near_dedup.signed(frame(spark, texts)).collect()}
    same = [np.mean([x == y for x, y in zip(sig[i]["registers"], sig[i + 1]["registers"], strict=True)]) for i in range(0, 80, 2)]
    exact = [len(a & b) / len(a | b) for a, b in zip(sets[::2], sets[1::2], strict=True)]
    assert abs(np.mean(same) - np.mean(exact)) < 0.03
    got = {r["doc_id"]: r["class_id"] for r in near_dedup.near_duplicates(frame(spark, texts)).collect()}
    assert [got[i] for i in range(80)] == classes_by_brute_force(texts)


def test_near_dedup_edges(spark):
    assert near_dedup.near_duplicates(frame(spark, [])).count() == 0
    assert near_dedup.near_duplicates(frame(spark, ["one two three four five six"])).first()["class_id"] == 0
    twice = frame(spark, ["a b c d e f", "q"]).unionByName(frame(spark, ["a b c d e f", "q"]))
    assert near_dedup.drop_near_copies(twice).count() == 2


def test_signature_estimates_probability_jaccard():
    rng = np.random.default_rng(2)
    off = []
    for _ in range(40):
        h = rng.integers(1, 1 << 47, 400).astype(np.uint64)
        w = rng.integers(1, 6, 400).astype(float)
        a, b = np.arange(0, 300), np.arange(100, 400)
        sig = [near_dedup.signatures(np.zeros(300, np.int64), h[x], w[x], 1, 500)[0] for x in (a, b)]
        # probability Jaccard: scale-free in each text's weights
        p = [np.zeros(400), np.zeros(400)]
        for side, x in zip(p, (a, b), strict=True):
            side[x] = w[x] / w[x].sum()
        exact = sum(1 / np.maximum(p[0] / p[0][d], p[1] / p[1][d]).sum() for d in range(100, 300))
        off.append((sig[0] == sig[1]).mean() - exact)
    assert abs(np.mean(off)) < 0.03


# --- BPE


def library(name):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(queries.tokenizer_file(name))
    t.no_truncation()
    t.no_padding()
    return t


def test_bpe_equals_the_library(spark, rows):
    texts = [t for _, t in rows] + ODD + ["a  <|endoftext|>  b", "it's 's  's\n\n x", "\u3000 a \u00a0 b"]
    t = library("byte_bpe_50k.json")
    got = {r["doc_id"]: r for r in bpe.round_trip_digests(frame(spark, texts), queries.tokenizer_file("byte_bpe_50k.tiktoken")).collect()}
    for i, x in enumerate(texts):
        ids = t.encode(x or "", add_special_tokens=False).ids
        assert got[i]["n_tokens"] == len(ids)
        assert got[i]["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert got[i]["decoded_sha256"] == hashlib.sha256(t.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_bpe_reuses_and_repairs(rows):
    own = bpe.Codec(queries.tokenizer_file("byte_bpe_50k.tiktoken"))
    passage = " ".join(t for _, t in sorted(rows)[:30])[:20000]
    texts = pa.array([f"{i} start {passage} end {i}" for i in range(20)])
    ids = [x for _, x in own.encode(texts)]
    assert ids == [own.plain(t) for t in texts.to_pylist()]
    assert own.reused_bytes > 10 * own.encoded_bytes
    assert own.repairs > 0.1 * own.joins > 10


def test_bpe_joins_of_real_and_hard_texts(rows):
    own, t = bpe.Codec(queries.tokenizer_file("byte_bpe_50k.tiktoken")), library("byte_bpe_50k.json")
    rng = random.Random(8)
    bits = [" ", "  ", "\n", "'", "'ll", "'re", "s", "ab", "Zw", "9", "é", "漢", "\u00a0", "\u3000", "<|endoftext|>", "<|endof", ".", "!?", "\x1c", "\u0085", "\u200b", "😀"]
    texts = [x or "" for _, x in rows] + ["".join(rng.choice(bits) for _ in range(rng.randint(0, 400))) for _ in range(600)]
    assert [x for _, x in own.encode(pa.array(texts))] == [e.ids for e in t.encode_batch(texts, add_special_tokens=False)]
    assert own.repairs > 100


def test_bpe_chunks_cut_anywhere_agree(rows, monkeypatch):
    monkeypatch.setattr(bpe, "MASK", 7)
    own = bpe.Codec(queries.tokenizer_file("byte_bpe_50k.tiktoken"))
    texts = [x or "" for _, x in rows][:60] + ODD[4:]
    assert [x for _, x in own.encode(pa.array(texts))] == [own.plain(x) for x in texts]
    assert own.repairs > 1000


def test_bpe_reuse_report(spark, docs):
    r = bpe.reuse(docs, queries.tokenizer_file("byte_bpe_50k.tiktoken")).first()
    assert r["encoded_bytes"] + r["reused_bytes"] == docs.agg(F.sum(F.octet_length("text"))).first()[0]
    assert r["repairs"] > 0


def test_bpe_general_forms(spark):
    path = queries.tokenizer_file("byte_bpe_50k.tiktoken")
    texts = ["hello there", "", "Ünï"]
    ids = bpe.encode(frame(spark, texts), path)
    assert [r["text"] for r in bpe.decode(ids, path).orderBy("doc_id").collect()] == texts


# --- chat


def test_chat_round_trip(spark):
    hard = ["\\", "\\\\", "### ", "#\\## ", "</turn>", "\n</turn>\n", "<\\/turn>", "", None, "é漢\n", "### a:\nb"]
    told = [(c, t, random.Random(c * 50 + t).choice(["user", "assistant", "a:\n### b", None]), random.Random(c * 99 + t).choice(hard)) for c in range(30) for t in range(c % 7 + 1)]
    told += told[:5]
    table = spark.createDataFrame(told, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.conversation_digests(table).collect()}
    by = {}
    for c, t, role, text in told:
        by.setdefault(c, []).append((t, role or "", text or ""))
    for c, turns in by.items():
        turns.sort()
        assert got[c]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
        learned = "".join(x for _, r, x in turns if r == "assistant")
        assert (got[c]["n_turns"], got[c]["loss_chars"], got[c]["loss_sha256"]) == (len(turns), len(learned), hashlib.sha256(learned.encode()).hexdigest())
    assert chat.conversation_digests(table.limit(0)).count() == 0


def test_reply_tree_branches(spark):
    nodes = [("r", 1, None, "user", "q", 0.0), ("r", 2, 1, "assistant", "good", 5.0), ("r", 3, 1, "assistant", "bad", 1.0), ("r", 4, 2, "user", "more", 4.0), ("r", 5, 3, "user", "less", 0.0), ("s", 9, None, "user", "alone", 1.0)]
    tree = spark.createDataFrame(nodes, "root string, node long, parent long, role string, text string, score double")
    best = {(r["root"], r["branch"]): [t["text"] for t in r["turns"]] for r in chat.best_paths(tree, branches=2).collect()}
    assert best == {("r", 1): ["q", "good", "more"], ("r", 2): ["q", "bad", "less"], ("s", 1): ["alone"]}


# --- personal data


def base_by_brute_force(text):
    found = []
    patterns = [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]
    for order, (kind, pattern) in enumerate(patterns):
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m[0])
            luhn = sum(sum(divmod(2 * int(d), 10)) if i % 2 else int(d) for i, d in enumerate(reversed(digits))) % 10 == 0
            fine = {"email": True, "ip": kind == "ip" and all(int(p) <= 255 for p in m[0].split(".")), "card": 14 <= len(digits) <= 19 and luhn, "phone": 10 <= len(digits) <= 15}[kind]
            if fine:
                found.append((m.start(), order, f"{kind}:{m.start()}:{m.end()}"))
    return [x for _, _, x in sorted(found)]


def test_pii_base_spans(spark, rows):
    hard = ["é a@b.c_d@e.f x@y.z.", "a@b.c@d.e", "1.2.3.4.5.6.7.8 256.1.1.1 001.002.3.0255", "4111 1111 1111 1111 and 4111  1111", "+1 (988) 555-2485 +12", "4111-1111-1111-1111-1111-11", "++1 (222) 333-4444)))", "x" * 3000 + "@", "1 " * 9000, "9" * 9000, "a.b" * 4000 + "@c.d", "漢字 me@x.org 10.0.0.1"]
    texts = [t for _, t in rows] + hard + ODD
    got = {r["doc_id"]: r for r in pii.span_digests(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        spans = base_by_brute_force(t or "")
        assert got[i]["base_sha256"] == hashlib.sha256(",".join(spans).encode()).hexdigest(), (i, spans)
        assert [x for x in got[i]["spans"].split(",") if x and not x.startswith("term")] == spans
        assert got[i]["n_email"] == sum(s.startswith("email") for s in spans)


def test_pii_terms_that_reveal_an_entity(spark):
    filler = ["plain words of other topics " * 3 + f"number{chr(97 + i % 26)} xyz" for i in range(60)]
    revealing = [f"case {chr(97 + i)} quillfeather wrote from me@corp.example.com about plain words" for i in range(6)]
    table = frame(spark, filler + revealing)
    spans = {r["doc_id"]: r["spans"] for r in pii.span_digests(table).collect()}
    assert all("term:" in spans[60 + i] for i in range(6)) and not any(spans[i] for i in range(60))
    texts = {r["doc_id"]: r["text"] for r in pii.sanitise(table).collect()}
    assert all("quillfeather" not in texts[60 + i] and "[EMAIL]" in texts[60 + i] and "plain words" in texts[60 + i] for i in range(6))
    assert [texts[i] for i in range(60)] == filler


def test_pii_terms_go_everywhere_and_one_text_is_no_evidence(spark):
    filler = [f"plain words of other topics number{chr(97 + i % 26)}" for i in range(60)]
    far = ["Quillfeather wrote plain words. " + f"of other topics {c} " * 30 + "from me@corp.example.com and quillfeather" for c in "xyz"]
    absent = "plain words of quillfeather and other topics"
    lone = "zanzibarian words of you@else.example.net and zanzibarian topics"
    clean = "plain words of zanzibarian topics"
    table = frame(spark, [*filler * 6, *far, absent, lone, lone, clean])
    texts = {r["doc_id"]: r["text"] for r in pii.sanitise(table).collect()}
    assert all("quillfeather" not in texts[360 + i].lower() and "[EMAIL]" in texts[360 + i] and "plain words" in texts[360 + i] for i in range(3))
    assert "quillfeather" not in texts[363] and "plain words of " in texts[363]
    assert texts[364] == texts[365] == lone.replace("you@else.example.net", "[EMAIL]") and texts[366] == clean
    assert [texts[i] for i in range(360)] == filler * 6
    spans = {r["doc_id"]: r["spans"] for r in pii.span_digests(table).collect()}
    assert "term:0:12" in spans[360].split(",") and "term:15:27" in spans[363].split(",")


def test_pii_terms_equal_brute_force(spark):
    rng = random.Random(3)
    vocabulary = [f"w{chr(97 + i % 26)}{chr(97 + i // 26)}ord" for i in range(150)]
    mails = ["a@one.org", "b@one.org", "c@two.org", "d@two.org"]
    tied = {"a@one.org": "alphaterm", "c@two.org": "gammaterm", "d@two.org": "gammaterm"}
    texts = []
    for i in range(260):
        w = [rng.choice(vocabulary) for _ in range(12)]
        if i % 13 == 0:
            m = rng.choice(mails)
            w += [m, *([tied[m]] if m in tied else [])]
        texts.append(" ".join(w))
    texts += texts[::65]
    found = {}
    for t in texts:
        spans = [m[0] for m in re.finditer(r"[a-z]+@[a-z]+\.org", t)]
        words = set(re.findall(r"[a-z]{3,}", re.sub(r"[a-z]+@[a-z]+\.org", " ", t)))
        words |= {x[:3] + "*" for x in words}
        found.setdefault(t, (words, {*spans, *(x.split("@")[1] for x in spans)}))
    n, df = len(texts), Counter(x for t in texts for x in found[t][0])
    de = Counter(e for _, es in found.values() for e in es)
    joint = Counter((x, e) for ws, es in found.values() for e in es for x in ws)
    over = {(x, e) for (x, e), j in joint.items() if j > 1 and math.log((j - 1 + de[e] / n) / df[x] * n / de[e]) / math.log(n / de[e]) >= pii.DISCLOSURE}
    want = {x: any((x[:3] + "*", e) in over for y, e in over if y == x) for x, _ in over if not x.endswith("*")}
    terms, _ = pii.disclosing(pii._keyed(frame(spark, texts)), Scratch(spark, "terms"))
    assert {r["term"]: r["removed"] for r in terms.collect()} == want and "gammaterm" in want


def test_pii_edges(spark):
    table = frame(spark, ODD).withColumn("terms", F.lit("own")).withColumn("text_key", F.lit(2))
    assert {r["doc_id"]: r["text"] for r in pii.sanitise(table).collect()} == dict(enumerate(ODD))
    assert pii.sanitise(table).columns == table.columns
    assert pii.span_digests(frame(spark, [])).count() == 0


# --- quality


def test_quality_against_labels(spark):
    sf = SF.replace("0.001", "0.01")
    scored = quality.quality_scores(spark.read.parquet(f"{sf}/documents.parquet"))
    both = scored.join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").collect()
    good, bad = [r["score"] for r in both if r["quality"] == 1], [r["score"] for r in both if r["quality"] == 0]
    auc = np.mean([[(g > b) + 0.5 * (g == b) for b in bad] for g in good])
    assert auc > 0.95 and np.mean([r["kept"] for r in both if r["quality"] == 1]) > 0.95


def test_label_model_recovers_accuracies():
    rng = np.random.default_rng(0)
    truth = rng.random(20000) < 0.7
    accuracy = [0.9, 0.8, 0.7, 0.6]
    seen = np.array([np.where(rng.random(20000) < a, truth, ~truth) for a in accuracy]).T.astype(int)
    patterns, counts = np.unique(seen, axis=0, return_counts=True)
    model = quality.expectation_maximisation(patterns, counts.astype(float))
    assert abs(model.prior - 0.7) < 0.05
    assert np.allclose(model.good[:, 2], accuracy, atol=0.05)


def test_quality_edges(spark):
    assert quality.quality_scores(frame(spark, [])).count() == 0
    assert quality.quality_scores(frame(spark, ODD)).count() == len(ODD)


# --- language


def test_language_held_out(spark):
    table = spark.read.parquet(SF.replace("0.001", "0.01") + "/documents.parquet")
    got = langid.languages(table).join(table.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in got if r["held_out"]]
    assert {r["doc_id"] for r in held} == {r["doc_id"] for r in got if zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0}
    assert np.mean([r["lang_pred"] == r["lang"] for r in held]) > 0.97
    assert np.mean([r["rejected"] for r in got]) < 0.01


def test_language_edges(spark):
    got = {r["doc_id"]: r for r in langid.languages(frame(spark, [*ODD, "123 !?", "\n"])).collect()}
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (0, 1, 3, len(ODD), len(ODD) + 1))
    assert got[5]["lang_pred"] == "en"
    assert langid.languages(frame(spark, [])).count() == 0
    extra = frame(spark, ["some words here", None]).withColumn("score", F.lit(1)).withColumn("lang_pred", F.lit("z"))
    assert langid.keep_accepted(extra).columns == extra.columns


# --- packing


def test_packing(spark, rows):
    texts = [t for _, t in rows] + ODD + ["it's we've '' ''s A1B2 <|endoftext|> x"]
    t = library("word_bpe_49k.json")
    got = packing.pack(frame(spark, texts), queries.tokenizer_file("word_bpe_49k.json"), group=64).collect()
    by, seqs = {}, {}
    for r in got:
        by.setdefault(r["doc_id"], []).append(r)
        seqs.setdefault(r["sequence_id"], []).append(r)
    for i, x in enumerate(texts):
        ids = [*t.encode(x or "", add_special_tokens=False).ids, 2]
        at = 0
        for r in sorted(by[i], key=lambda r: r["start"]):
            assert r["start"] == at and r["doc_tokens"] == len(ids)
            assert r["ids_crc32"] == zlib.crc32(np.array(ids[at : at + r["length"]], "<u4").tobytes())
            at += r["length"]
        assert at == len(ids)
    for s in seqs.values():
        at = 0
        for r in sorted(s, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 4096
    assert packing.pack(frame(spark, []), queries.tokenizer_file("word_bpe_49k.json")).count() == 0


def test_word_coder_equals_the_library():
    own, t = packing.coder(queries.tokenizer_file("word_bpe_49k.json")), library("word_bpe_49k.json")
    rng = random.Random(4)
    letters = "abcdefghijklmnopqrstuvwxyzABCéüñßÀÿ0123456789'.,!#&*()-_ \n\t"
    texts = ["".join(rng.choice(letters) for _ in range(rng.randint(0, 60))) for _ in range(3000)]
    assert [own.encode(x) for x in texts] == [np.array(e.ids, "<u4").tobytes() for e in t.encode_batch(texts, add_special_tokens=False)]


def test_tournament_tree_is_first_fit():
    rng = np.random.default_rng(1)
    lengths = rng.integers(1, 4097, 300)
    bins, _ = packing.first_fit_decreasing(lengths)
    room = []
    for i in np.argsort(-lengths, kind="stable"):
        b = next((j for j, r in enumerate(room) if r >= lengths[i]), len(room))
        if b == len(room):
            room.append(4096)
        room[b] -= lengths[i]
        assert bins[i] == b


def test_kernels_never_cross_rows():
    texts = ["ab cd", "", "ef gh ij kl mn op", "x"]
    (_, _, data, offsets), *rest = list(textkit.blocks(pa.array(texts)))
    assert not rest
    h, row = textkit.shingles(data, offsets)
    assert row.tolist() == [0, 2, 2, 3] and len(set(h.tolist())) == 4
    alone = [textkit.shingles(np.frombuffer(t.encode(), np.uint8), np.array([0, len(t)]))[0].tolist() for t in texts]
    assert [x for a in alone for x in a] == h.tolist()
