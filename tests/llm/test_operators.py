"""The training-data operators against brute force, round trips and edge cases."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pytest
import zstandard

from switchlab.llm import byte_bpe, factor_machine, html_extract, packing, quality_rules, simhash, suffix_dedup, token_files, topk, url_filter
from switchlab.llm.queries import vocabulary

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long, host string, row long"
EDGE = [
    (5, "The same line of ten words stands here for all of us.\nx y z", "en", "a", 60, "clash", 1),
    (5, "The same line of ten words stands here for all of us.\nx y z", "en", "a", 60, "clash", 1),
    (None, None, None, None, None, None, None),
    (7, "", "en", None, 0, "h", 2),
    (8, "word " * 30000, "en", "b", 150000, "h", 3),
    (2, "a b\u00a0c\u2003d \U0001f600 \x1c e\u0301 <|endoftext|> It's 12,5 \r\n\n  end ", "xx", "a", None, "h", 4),
    (1, "The same line of ten words stands here for all of us.\nother words follow in this one, quite different", "en", "a", 99, "h", 5),
]


@pytest.fixture(scope="module")
def edge(spark):
    return spark.createDataFrame(EDGE, DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def brute_repeats(docs, length):
    owner = {}
    raw = [((1 << 63) - 1 if i is None else i, (t or "").encode()) for i, t in docs]
    for i, t in raw:
        for k in range(len(t) - length + 1):
            w = t[k : k + length]
            owner[w] = min(owner.get(w, i), i)
    out = []
    for i, t in raw:
        gone = [False] * len(t)
        for k in range(len(t) - length + 1):
            if owner[t[k : k + length]] < i:
                gone[k : k + length] = [True] * length
        kept = bytes(b for b, g in zip(t, gone) if not g)
        spans = sum(g and (k == 0 or not gone[k - 1]) for k, g in enumerate(gone))
        out.append((None if i == (1 << 63) - 1 else i, len(t), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("hot", [4096, 2])
def test_substrings_match_brute_force(spark, edge, hot):
    rng = random.Random(4)
    words = ["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta"]
    passage = " ".join(rng.choice(words) for _ in range(30))
    docs = [(r[0], (r[1] or "")[:3000] if r[1] is not None else None) for r in EDGE]
    for i in range(60):
        own = " ".join(rng.choice(words) + str(rng.randrange(9)) for _ in range(rng.randrange(0, 60)))
        docs.append((i % 50 + 10, own + (passage[rng.randrange(40) :] if i % 3 == 0 else "") + own[:20]))
    plan = suffix_dedup.SubstringPlan(batch_bytes=4000, shard_symbols=500, merge_symbols=3000, hot_runs=hot)
    got = suffix_dedup.dedup(spark.createDataFrame(docs, "doc_id long, text string"), plan)
    assert Counter(map(tuple, got.collect())) == Counter(brute_repeats(docs, 50))


@pytest.mark.parametrize("length,gram", [(24, 10), (30, 16), (50, 24)])
def test_merged_transforms_give_smallest_owner(length, gram):
    rng = random.Random(length)
    plan = suffix_dedup.SubstringPlan(length=length, gram=gram, shard_symbols=700)
    base = [bytes(rng.choice(b"ab") for _ in range(300)) for _ in range(3)]
    segs = [b[i : i + length + rng.randrange(20)] for _ in range(25) for b in [rng.choice(base)] for i in [rng.randrange(200)]]
    own = np.array([rng.randrange(5) for _ in segs])
    got = suffix_dedup.smallest_owner(np.frombuffer(b"".join(segs), np.uint8), np.array(list(map(len, segs))), own, plan)
    best = {}
    for s, o in zip(segs, own):
        for k in range(len(s) - length + 1):
            best[s[k : k + length]] = min(best.get(s[k : k + length], 9), o)
    assert got.tolist() == [best[s[k : k + length]] for s in segs for k in range(len(s) - length + 1)]


def test_merge_orders_rows_and_tells_prefixes():
    text = [b"banana", b"bandana", b"ananas"]
    shards = [np.append(np.frombuffer(t, np.uint8).astype(np.uint16) + 1, 0) for t in text]
    made = [suffix_dedup.shard_transform(s, 20) for s in shards]
    shard, row, common = suffix_dedup.merge_transforms([t for _, t in made], 20)
    suffixes = [text[z][made[z][0][r] :] for z, r in zip(shard, row)]
    assert suffixes == sorted(suffixes)
    for k in range(1, len(suffixes)):
        a, b = suffixes[k - 1], suffixes[k]
        n = next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
        assert common[k] == n or a == b


def test_minimizer_runs_cover_every_string_once():
    rng = random.Random(1)
    docs = [bytes(rng.choice(b"abc") for _ in range(n)) for n in (0, 3, 49, 50, 51, 200, 40000, 0)]
    raw = b"".join(docs)
    b = suffix_dedup.Batch(np.arange(8).astype("<i8").tobytes(), np.array([len(d) for d in docs], "<i8").tobytes(), zstandard.ZstdCompressor().compress(raw), len(raw))
    a = b.anchors(suffix_dedup.SubstringPlan())
    assert a.n.sum() == sum(max(0, len(d) - 49) for d in docs)
    key = {}
    for s, n, m in zip(a.start, a.n, a.m):
        for k in range(n):
            assert key.setdefault(raw[s + k : s + k + 50], m) == m


def test_equal_digests_are_compared_by_bytes():
    buf = np.frombuffer(b"abcdeXabcdeYabcdfZabcdeWxbcde", np.uint8)
    start, size = np.array([0, 6, 12, 18, 24]), np.full(5, 5)
    order, new = suffix_dedup.equal_groups(buf, start, size, np.arange(5), np.array([True, False, False, False, False]))
    groups = {tuple(sorted(order[np.cumsum(new) - 1 == g])) for g in range(new.sum())}
    assert groups == {(0, 1, 3), (2,), (4,)}
    a = suffix_dedup.Batch(np.arange(2).astype("<i8").tobytes(), np.array([120, 120], "<i8").tobytes(), zstandard.ZstdCompressor().compress(bytes(range(100, 220)) + bytes(range(60, 180))), 240)
    plan = suffix_dedup.SubstringPlan()
    runs = a.anchors(plan)
    same = suffix_dedup.Anchors(runs.doc, runs.start, runs.n, np.full_like(runs.m, 7), np.full_like(runs.s, 9), runs.grams)
    bits = {k: (b"\xff" * 8, b"") for k in range(4)}
    c, head, place = suffix_dedup._candidates(a.buf, same, bits, 4, plan)
    for k, h in enumerate(head[place]):
        assert bytes(a.buf[c.start[k] : c.start[k] + c.n[k] + 49]) == bytes(a.buf[c.start[h] : c.start[h] + c.n[h] + 49])


def test_without_repeats_keeps_columns(spark, edge):
    got = suffix_dedup.without_repeats(edge)
    assert got.columns == edge.columns
    rows = {(r["doc_id"], r["row"]): r for r in got.collect()}
    cut = rows[(5, 1)]
    assert cut["text"] == "\nx y z"[-len(cut["text"]) :] and cut["n_chars"] == len(cut["text"])
    assert rows[(7, 2)]["text"] == "" and rows[(None, None)]["text"] is None and rows[(1, 5)]["n_chars"] == 99


def brute_components(docs):
    fps = [(i, simhash.fingerprint_of(t)) for i, t in docs]
    comp = list(range(len(fps)))
    for a in range(len(fps)):
        for b in range(a):
            if bin(fps[a][1] ^ fps[b][1]).count("1") <= 2:
                x, y = comp[a], comp[b]
                comp = [min(x, y) if c in (x, y) else c for c in comp]
    out = []
    for k, (i, f) in enumerate(fps):
        ids = [d for (d, _), c in zip(fps, comp) if c == comp[k] and d is not None]
        out.append((i, f - (1 << 64) if f >> 63 else f, min(ids) if ids else None))
    return out


def test_fingerprints_and_components(spark):
    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    base = docs[3][1].split()
    for k in range(12):
        w = list(base)
        w[k * 5 % len(w)] = "changed"
        docs.append((1000 + k, " ".join(w)))
    docs += [(r[0], r[1]) for r in EDGE]
    got = simhash.link_fingerprints(spark.createDataFrame(docs, "doc_id long, text string"))
    assert Counter(map(tuple, got.collect())) == Counter(brute_components(docs))


def test_fingerprint_by_definition():
    import xxhash

    text = "Ab c D e\u00c9"
    sh = [b"ab c d", "c d e\u00c9".encode()]
    h = [xxhash.xxh64_intdigest(s, 42) for s in sh]
    assert simhash.fingerprint_of(text) == sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > 2)
    assert simhash.fingerprint_of(None) == 0 and simhash.fingerprint_of("one") == xxhash.xxh64_intdigest(b"one", 42)


def test_golay_keys_meet_within_two_bits():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 1 << 23, 300)
    y = x.copy()
    for _ in range(2):
        y ^= 1 << rng.integers(0, 23, 300)
    (ra, ka), (rb, kb) = simhash.segment_keys(x), simhash.segment_keys(y)
    for i in range(300):
        assert set(ka[ra == i]) & set(kb[rb == i])
    assert np.bincount(ra).max() <= 6


@pytest.mark.parametrize("dense", [0, 4096])
def test_links_within_find_all_classes(dense):
    rng = np.random.default_rng(2)
    fps = np.unique((rng.integers(0, 1 << 62, 8)[:, None] ^ (1 << rng.integers(0, 62, (8, 6)))).astype(np.uint64).ravel())
    a, b = simhash._links_within(fps, 2, dense)
    whole = [(i, j) for i in range(len(fps)) for j in range(i) if int(fps[i] ^ fps[j]).bit_count() <= 2]
    def classes(links):
        c = list(range(len(fps)))
        for i, j in links:
            x, y = c[i], c[j]
            c = [min(x, y) if v in (x, y) else v for v in c]
        return c
    assert classes(zip(a, b)) == classes(whole)


def test_near_copies_keep_one_of_a_group(spark):
    rng = random.Random(8)
    words = ["".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(400)]
    clean = [" ".join(rng.choice(words) for _ in range(150)) for _ in range(20)]
    docs = [(i, t) for i, t in enumerate(clean)]
    for i in range(20):
        w = clean[0].split()
        w[rng.randrange(150)] = "other"
        docs.append((100 + i, " ".join(w)))
        docs.append((200 + i, clean[1]))
    docs += [(300, ""), (301, None)]
    got = {r["doc_id"] for r in simhash.near_copies(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == set(range(20)) | {300}


def five_words(text):
    w = text.lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def block_edit(rng, words, gone):
    """``words`` with a block of ``gone`` words replaced by others."""
    at = rng.randrange(len(words) - gone)
    return words[:at] + [f"n{rng.randrange(10**9)}" for _ in range(gone)] + words[at + gone :]


def jaccard(a, b):
    return len(five_words(a) & five_words(b)) / len(five_words(a) | five_words(b))


def test_near_copies_catch_block_edits(spark):
    rng = random.Random(18)
    docs, want = [], set()
    for i in range(60):
        base = [f"w{rng.randrange(10**6)}" for _ in range(200)]
        other = block_edit(rng, base, 10 + i % 8)
        assert jaccard(" ".join(base), " ".join(other)) >= 0.8
        docs += [(2 * i, " ".join(base)), (2 * i + 1, " ".join(other))]
        want.add(2 * i)
    got = {r["doc_id"] for r in simhash.near_copies(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == want


def test_large_buckets_of_near_copies_match_brute_force(spark):
    rng = random.Random(19)
    base = [[f"b{k}x{i}" for i in range(60)] for k in range(3)]
    docs = [(i, " ".join(block_edit(rng, base[i % 3][:], rng.randrange(1, 16)))) for i in range(150)]
    root = list(range(len(docs)))
    for i in range(len(docs)):
        for j in range(i):
            if root[i] != root[j] and jaccard(docs[i][1], docs[j][1]) >= 0.8:
                root = [root[j] if r == root[i] else r for r in root]
    plan = simhash.NearCopies(dense=4, leaders=1)
    got = {r["doc_id"] for r in simhash.near_copies(spark.createDataFrame(docs, "doc_id long, text string"), plan).collect()}
    assert got == {min(i for i, r in enumerate(root) if r == k) for k in set(root)}


def brute_near(docs, alike=0.8):
    """Ids that stay, by comparing every document with every other."""
    sets = [five_words(t or "") if (t or "").split() else set() for _, t in docs]
    root = list(range(len(docs)))
    for i in range(len(docs)):
        for j in range(i):
            both = len(sets[i] & sets[j]) / max(1, len(sets[i] | sets[j]))
            if root[i] != root[j] and (both >= alike or not sets[i] and not sets[j]):
                root = [root[j] if r == root[i] else r for r in root]
    return {min(docs[i][0] for i, r in enumerate(root) if r == k) for k in set(root)}


@pytest.mark.parametrize("plan", [simhash.NearCopies(), simhash.NearCopies(hot_rows=4, dense=3, leaders=1, slots=64), simhash.NearCopies(broadcast_rows=0)])
def test_near_copies_match_brute_force(spark, plan):
    rng = random.Random(21)
    vocabulary = [f"v{i}" for i in range(300)]
    docs = [(0, None), (1, ""), (2, "one"), (3, "One"), (4, "two words"), (5, "two  words")]
    for g in range(12):
        base = [rng.choice(vocabulary) for _ in range(rng.choice([6, 9, 30, 120]))]
        for _ in range(rng.choice([1, 2, 5, 40])):
            words = list(base)
            for _ in range(rng.choice([0, 0, 1, 2])):
                words[rng.randrange(len(words))] = rng.choice(vocabulary)
            if rng.random() < 0.2:
                words = block_edit(rng, words, max(1, len(words) // 12)) if len(words) > 2 else words
            docs.append((len(docs), " ".join(words)))
    # a bucket that a third of the documents share without being alike
    docs += [(len(docs) + i, " ".join(["the same five words here"] + [f"x{i}y{k}" for k in range(6)])) for i in range(60)]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(7)
    assert {r["doc_id"] for r in simhash.near_copies(df, plan).collect()} == brute_near(docs)


def test_stages_keep_clashing_columns_and_repeated_rows(spark):
    line = "some words that are said once and once only in this place of the world"
    names = ["__row", "__text", "__kept", "__r", "row", "host", "key_1", "key_2", "one", "pack_id", "pack_text", "pack_null", "k1", "node", "lines"]
    rows = [(i, f"{line} {i} " + " ".join(f"w{i}x{k}" for k in range(40)), "s", 9, *[f"c{i}"] * len(names)) for i in range(6)]
    rows += [rows[2], rows[2], (None, rows[3][1], None, None, *[None] * len(names)), (None, None, None, None, *[None] * len(names))]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars int, " + ", ".join(f"`{n}` string" for n in names))
    for f, n in ((quality_rules.keep_good, 9), (simhash.near_copies, 7), (suffix_dedup.without_repeats, 9)):
        got = f(df).collect()
        assert len(got) == n, f
        assert got[0].asDict().keys() == set(df.columns) and all(r["__row"] == f"c{r['doc_id']}" for r in got if r["doc_id"] is not None)
    assert [r["doc_id"] for r in simhash.near_copies(df).filter("doc_id = 2").collect()] == [2]
    wide = df.withColumn("url", F_lit("http://a.com/x")).withColumn("page_id", df.doc_id).withColumn("rule", df.text).withColumn("verdict", df.text)
    assert {r["verdict"] for r in url_filter.judge(wide, [url_filter.parse_rule("block", "com/")]).collect()} == {"block"}


def F_lit(x):
    from pyspark.sql import functions as F

    return F.lit(x)


def test_long_urls_and_repeated_pages(spark):
    rules = [url_filter.parse_rule("block", "com/a"), url_filter.parse_rule("allow", "www.com/ab")]
    long = "http://" + "www." * 500 + "com/" + "ab" * 50_000
    rows = [(1, long), (1, long), (1, "http://www.com/abc"), (2, "http://" + "x" * 100_000 + ".com/a"), (3, "://"), (4, "")]
    got = Counter((r["page_id"], r["rule"], r["verdict"]) for r in url_filter.judge(spark.createDataFrame(rows, "page_id long, url string"), rules).collect())
    assert got == Counter({(1, "www.com/ab", "allow"): 3, (2, "com/a", "block"): 1, (3, None, "allow"): 1, (4, None, "allow"): 1})


def test_documents_below_the_similarity_stay(spark):
    rng = random.Random(20)
    docs = []
    for i in range(60):
        base = [f"w{rng.randrange(10**6)}" for _ in range(200)]
        other = block_edit(rng, base, 22 + i % 12)
        assert 0.65 < jaccard(" ".join(base), " ".join(other)) < 0.8
        docs += [(2 * i, " ".join(base)), (2 * i + 1, " ".join(other))]
    docs += [(1000, "five words and some more to come here"), (1001, "to come here five words and some more")]
    assert simhash.near_copies(spark.createDataFrame(docs, "doc_id long, text string")).count() == len(docs)


def brute_rules(text):
    text = text or ""
    import re

    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    windows = Counter(tuple(words[i : i + 5]) for i in range(len(words) - 4))
    hit = {i + k for i in range(len(words) - 4) if windows[tuple(words[i : i + 5])] > 1 for k in range(5)}
    seen, dup = set(), 0
    for line in text.split("\n"):
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(hit)


def test_rule_statistics_match_brute_force(spark, edge):
    for t in [r[1] for r in EDGE] + [r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]:
        assert quality_rules.base_statistics(t) == brute_rules(t)
    rows = {(r["doc_id"], r["n_words"]): r for r in quality_rules.judge(edge.drop("row")).collect()}
    assert rows[(None, 0)]["base_failed"] and not rows[(None, 0)]["kept"]
    assert rows[(8, 30000)]["base_failed"] and len(rows) == 6


def test_kept_documents_lose_the_frequent_lines(spark):
    line = "this very line is found in many documents of one host only"
    own = ["\n".join(" ".join(f"w{i}x{k}x{j}" for j in range(12)) for k in range(2)) for i in range(60)]
    rows = [(i, t.replace("\n", f"\n{line.upper()}  \n") + f"\n{line}" if i < 50 else t + " ", "h", 7) for i, t in enumerate(own)]
    rows.append((100, f"{line}\n{own[0]}", "g", 7))
    df, joined = spark.createDataFrame(rows, "doc_id long, text string, source string, n_chars int"), quality_rules.LineLimits(broadcast_rows=0)
    got = {r["doc_id"]: (r["text"], r["n_chars"]) for r in quality_rules.keep_good(df).collect()}
    assert got == {r["doc_id"]: (r["text"], r["n_chars"]) for r in quality_rules.keep_good(df, joined).collect()}
    assert sorted(quality_rules.judge(df).drop("row").collect()) == sorted(quality_rules.judge(df, joined).drop("row").collect())
    assert got == {i: (t, len(t)) if i < 50 else (t + " ", 7) for i, t in enumerate(own)} | {100: (rows[-1][1], 7)}


def test_frequent_lines_deplete_documents(spark):
    line = "this very line is found in many documents of one host only"
    rows = [(i, f"{line}\n{line}" if i < 40 else f"{line}\nown words {i} " + " ".join(f"w{i}x{k}" for k in range(30)), "h") for i in range(80)]
    rows += [(100 + i, f"{line}\n" + " ".join(f"v{i}x{k}" for k in range(30)), "g") for i in range(20)]
    got = {r["doc_id"]: r for r in quality_rules.judge(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert not any(got[i]["kept"] for i in range(40)) and all(got[i]["kept"] for i in range(40, 80)) and all(got[100 + i]["kept"] for i in range(20))
    assert got[0]["words_left"] == 0 and got[50]["words_left"] == got[50]["n_words"] - 12


def test_factor_machine_learns_and_is_linear(spark):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = factor_machine.score(docs, factor_machine.fit(docs, labels)).join(labels, "doc_id").filter("held_out").toPandas()
    right = ((got["score"] >= 0.5).astype(int) == got["quality"]).mean()
    assert right > 0.95
    rng = np.random.default_rng(0)
    m = factor_machine.FM(0.3, rng.normal(size=50), rng.normal(size=(50, 4)))
    idx, val = np.array([3, 7, 9, 20]), rng.normal(size=4)
    pairs = sum(m.v[idx[i]] @ m.v[idx[j]] * val[i] * val[j] for i in range(4) for j in range(i))
    assert np.isclose(m.raw(idx, val, np.array([0]))[0], 0.3 + m.w[idx] @ val + pairs)


def test_factor_machine_learns_one_text_an_id(spark):
    rows = [(1, f"text number {i}", i) for i in range(500)] + [(k, "good words here" if k % 2 else "BAD!!! words $$$", 9) for k in range(2, 60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_chars long").repartition(4)
    labels = spark.createDataFrame([(k, k % 2) for k in range(1, 60)] + [(4, 1), (4, 1)], "doc_id long, quality int")
    seen = []
    keep = factor_machine.train
    try:
        factor_machine.train = lambda rows, y, cfg: seen.append(len(rows)) or keep(rows, y, cfg)
        one = factor_machine.fit(docs, labels)
        two = factor_machine.fit(docs.orderBy("text"), labels)
    finally:
        factor_machine.train = keep
    assert seen[0] <= 61 and np.array_equal(one.w, two.w)


def test_factor_machine_edges(spark, edge, empty):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    m = factor_machine.fit(edge, none)
    rows = factor_machine.score(edge, m).collect()
    assert len(rows) == len(EDGE) and all(0 <= r["score"] <= 1 for r in rows)
    assert factor_machine.score(empty, m).count() == 0
    assert factor_machine.keep_good(edge, none).columns == edge.columns


def brute_search(rows, k=5):
    want = []
    for a, (q, e) in enumerate(rows):
        if q % 50 == 0:
            s = sorted((-int(sum(int(x) * int(y) for x, y in zip(e, f))), i) for b, (i, f) in enumerate(rows) if b != a and len(f) == len(e))[:k]
            want += [(q, r + 1, i, -x) for r, (x, i) in enumerate(s)]
    return Counter(want)


def test_search_matches_brute_force(spark):
    rng = np.random.default_rng(3)
    v = [(int(i), rng.normal(size=8).tolist(), 0) for i in range(300)]
    v += [(300 + i, v[50][1], 0) for i in range(20)] + [(400, None, 0), (401, [1.0, None], 0), (450, [float("nan")] * 8, 0), (None, [0.0] * 8, 0), (500, [1.0, 2.0], 0)]
    v += [(100, rng.normal(size=8).tolist(), 0), (100, v[100][1], 0), (7, v[7][1], 0)]  # repeated ids, rows too
    df = spark.createDataFrame(v, "vec_id long, embedding array<double>, row int").selectExpr("*", "row AS query", "row AS score", "row AS rank", "row AS v")
    got = topk.search(df, vector_tile=64, query_tile=4).collect()
    ok = [(i, np.floor(256 * np.array(e))) for i, e, _ in v if i is not None and e is not None and None not in e and np.isfinite(e).all()]
    assert Counter(tuple(r) for r in got) == brute_search(ok)


def test_search_stops_reading_on_skewed_lists():
    rng = np.random.default_rng(6)
    v = np.floor(rng.pareto(1.2, (2000, 6)) * 10)
    q = np.concatenate([v[:20], -v[20:30]])
    lists, own = topk.Lists(v), np.full(len(q), -1)
    found = topk.nra(q, own, lists, 5)
    assert sum(f.depth < len(v) for f in found[:20]) >= 15  # most stop before the end
    for f, x in zip(found, q):
        scores = v @ x
        assert set(np.argsort(-scores, kind="stable")[:5]) <= set(f.at) or sorted(scores[f.at])[-5:] == sorted(scores)[-5:]
        assert f.scores is None or np.array_equal(f.scores, scores[f.at])


def test_search_large_numbers_are_exact():
    q = np.array([[2.0**40, 3.0, 1.0]])
    v = np.array([[2.0**20, 1.0, 0.0], [2.0**20, 1.0, 1.0], [0.0, 0.0, 1.0]])
    assert topk.best(q, np.array([9]), v, np.array([1, 2, 3]), np.array([1, 2, 3]), 2) == [(0, 1, 2**60 + 4), (0, 0, 2**60 + 3)]


def test_url_rules(spark):
    rules = [url_filter.parse_rule(v, t) for v, t in [("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/")]]
    urls = ["http://example.com/en/x?q", "https://www.Example.com/en/1#t", "http://a.net/es/", "http://a.net/fr", "x://myexample.com/en/", "http://com/", "http://b.com", None, "no url", "http://d.b.a.net/es/q", "HTTP://NET/es/"]
    df = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")
    want = ["example.com/en/", "www.example.com/en/", "net/es/", None, "com/", "com/", None, None, None, "net/es/", "net/es/"]
    for size in (500_000, 1):
        got = {r["page_id"]: r for r in url_filter.judge(df, rules, slice_rules=size).collect()}
        assert [got[i]["rule"] for i in range(len(urls))] == want
        assert got[0]["verdict"] == "block" and got[3]["verdict"] == "allow" and got[1]["host"] == "www.example.com"
    assert url_filter.judge(df.limit(0), rules).count() == 0
    assert url_filter.judge(df, []).filter("rule is null").count() == len(urls)


def test_html():
    page = """<html><head><title>T</title><script>var a="<p>no</p>";</script></head><body><header>Site name</header><nav><a href=x>Menu</a></nav>
    <div class="cookie-notice">We use cookies on this site for all of the things</div><article><h1>A title</h1><p>First &amp; the text of it&nbsp;goes <b>on</b> here.<p>Sh is.</p>
    <div class='ad'>Buy the thing of the day</div><aside>Side</aside><p>Last one.</p><!-- x --><section id="comments"><p>I liked the text of it, it was good for me</p></section></article><footer>&copy; me</footer></body>"""
    assert html_extract.main_text(page) == "A title First & the text of it goes on here. Sh is. Last one."
    assert html_extract.main_text(None) == "" and html_extract.main_text("<") == "" and html_extract.main_text("<p <b>") == ""
    assert html_extract.main_text("<body><div id=top-menu>Home</div><div class='post-content'><p>Yes, so.<p class='notice'>Read the terms<p>No.</div><div class=sidebar>Old</div>") == "Yes, so. No."
    long = " ".join(["the word of a man"] * 20)
    assert html_extract.main_text(f"<body><ul><li><a href=x>one</a></li></ul><p>{long}</p><p>Short end.</p></body>") == f"{long} Short end."


def quadratic_labels(found, rules=html_extract.BlockRules()):
    """Both passes by their definition: each undecided block looks at every other."""
    first = [html_extract.first_pass(b, rules) for b in found]
    if "in" not in [x for x, _ in first]:
        first = [("in" if not x and k == "near" else x, k) for x, k in first]
    out = []
    for i, b in enumerate(found):
        if first[i][0]:
            out.append(first[i][0])
            continue
        pool = [j for j in range(len(found)) if first[j][0] and (not b.article or found[j].article == b.article and found[j].place != html_extract.OUTSIDE)]
        near = min((abs(i - j) for j in pool), default=0)
        told = {first[j][0] for j in pool if abs(i - j) == near and (j > i or not b.heading or i + near not in pool)}
        out.append(told.pop() if len(told) == 1 else "in" if b.article else "out")
    return out


def test_html_labels_match_their_definition():
    rng = random.Random(12)
    words = ["the", "of", "and", "to", "house", "river", "stone", "blue", "walks"]
    for case in range(150):
        parts = []
        for _ in range(rng.randrange(1, 14)):
            text = " ".join(rng.choice(words[: 4 + 5 * (rng.random() < 0.8)] if rng.random() < 0.8 else words[4:]) for _ in range(rng.choice([1, 4, 9, 12, 22, 40])))
            tag = rng.choice(["p", "div", "section", "li", "h2", "nav", "aside", "article", 'div class="related-posts"', 'div class="ad-box"', 'div class="side-effects"'])
            text = f"<a href=x>{text}</a>" if rng.random() < 0.2 else text
            parts.append(f"<{tag}>{text}</{tag.split()[0]}>" if rng.random() < 0.9 else f"<{tag}>{text}")
        found = html_extract.blocks("".join(parts))
        assert [b.label for b in html_extract.label(found)] == quadratic_labels(found), case


def test_html_without_article_by_density():
    rng = random.Random(13)
    prose = lambda n: " ".join(rng.choice(["the", "of", "a", "and", "harbour", "keeps", "old", "boats"]) for _ in range(n))
    a, b, c = prose(40), prose(60), prose(64)
    page = f'<body><ul><li><a href=x>one</a><li><a href=y>two</a></ul><div><h2>Boats now</h2><p>{a}</p><p>So it is.</p><p>{b}</p></div><div><a href=1>first story</a> <a href=2>next story</a></div><p>{" ".join(["Lorem"] * 30)}</p></body>'
    assert html_extract.main_text(page) == f"Boats now {a} So it is. {b}"
    for holder in ('<p class="side-effects">%s</p>', '<div class="search-theory">%s</div>', "<object>%s</object>", '<article><section class="related-work"><p>%s</p></section></article>', '<div class="related">%s</div>'):
        assert html_extract.main_text(f"<body><ul><li><a href=x>one</a></ul>{holder % c}</body>") == c, holder
    assert html_extract.main_text(f'<body><p>{a}</p><div id="comments"><p>{c}</p></div><div class="cookieNotice">{b}</div></body>') == a


def test_html_long_pages_are_linear():
    import time

    began = time.time()
    short = "<p>few words</p>" * 100_000
    assert html_extract.main_text(f"<article>{short}</article>").count("few") == 100_000
    deep = "<div>" * 50_000 + "<article><p>" + "the sea and the land " * 9 + "</p></article>" + "</div>" * 50_000 + "<footer>" + "the end of it " * 9 + "</footer>"
    assert html_extract.main_text(deep).split() == ("the sea and the land " * 9).split()
    assert time.time() - began < 30


def test_html_rows_and_columns(spark):
    rows = [(1, "u", "<p>" + "the sea and the land " * 9, "x", 5), (1, "u", "<p>" + "the sea and the land " * 9, "x", 5), (None, None, None, None, None)]
    got = html_extract.extract(spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars int")).collect()
    assert sorted((r["page_id"] or 0, r["n_chars"]) for r in got) == [(0, 0), (1, 188), (1, 188)]


def test_html_pages_are_their_articles(spark):
    import html
    import re

    for r in spark.read.parquet(f"{SF}/pages.parquet").collect():
        body = re.search(r"<article>(.*?)</article>", r["html"], re.S)[1]
        blocks = [" ".join(html.unescape(re.sub(r"<[^>]*>", "", b)).split()) for b in re.split(r"</?(?:p|h1|br)>", body)]
        assert html_extract.main_text(r["html"]) == " ".join(b for b in blocks if b)


def test_byte_bpe_as_the_library(spark, edge):
    from switchlab import _tokenizer_assets
    import tiktoken

    path = vocabulary("byte_bpe_50k.tiktoken")
    ranks = {t: r for r, t in enumerate(byte_bpe.load_ranks(path))}
    lib = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    docs = edge.select("doc_id", "text").unionByName(spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")).collect()
    texts = [r["text"] for r in docs] + ["  two  spaces ", "\n\n a", " x", "x ", "a\u3000b", "it's\tTAB \t x", "\u2581 mark", "\x00\x01 zero"]
    bpe = byte_bpe.ByteBPE(path, _tokenizer_assets.PATTERN)
    for t, (ids, decimal) in zip(texts, bpe.encode(texts)):
        want = lib.encode_ordinary(t or "")
        assert ids.tolist() == want and decimal.decode() == " ".join(map(str, want)) and bpe.decode(ids) == (t or "").encode()
    assert byte_bpe.round_trip(edge, path, _tokenizer_assets.PATTERN).count() == len(EDGE)


def library_ids(texts):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    return [lib.encode(t or "", add_special_tokens=False).ids for t in texts]


MORE = ["a..b. c.,d É. İX ΑΣ. ΑΣ x", "é. É,", "\x1c a\x1cb\x85c", "it's don't IT'S.", "１２ 12ab, ²", "ŉ. ß, ẞ", "中文. 字,", "a\u200bb.", "\ufeffhi.", "x<|startoftext|>y. Z,", "<|ENDOFTEXT|>"]


def test_signs_behind_a_word_are_looked_up_apart(monkeypatch):
    """Only words and runs of signs go to the library, and the ids are those of the whole texts."""
    from tokenizers import Tokenizer

    from switchlab.llm.tokens import ChunkEncoder

    path = vocabulary("word_bpe_49k.json")
    texts = ["Geheit!! geheit,!! tzpfber.&&& don't! o'clock?' it's, 'S. a_b_ x- caf\u00e9... \u00c9T\u00c9,,", "<|endoftext|>, ab<|endoftext|> ab<| AB|> (a) [b]~ l'eau: 3! e\u0301!", None]
    enc, asked = ChunkEncoder(path), []
    chunks = enc._chunks
    monkeypatch.setattr(enc, "_chunks", lambda x: (asked.extend(x), chunks(x))[1])
    lib = Tokenizer.from_file(path)
    for few in ([t] for t in texts):
        assert [np.frombuffer(x, "<u4").tolist() for x in enc.encode(few)] == [lib.encode(t or "", add_special_tokens=False).ids for t in few]
    assert not {b"geheit!!", b"geheit,!!", b"tzpfber.&&&", b"x-"} & set(asked)
    assert {b"!!", b",!!", b".&&&"} <= set(asked)


def test_token_files(spark, edge, empty):
    docs = [(r[0], r[1]) for r in EDGE] + [(50 + i, t) for i, t in enumerate(MORE)]
    index, folder = token_files.write_files(spark.createDataFrame(docs, "doc_id long, text string"), vocabulary("word_bpe_49k.json"), width=64)
    got = sorted(map(tuple, token_files.read_back(index, folder).collect()), key=lambda r: r[1])
    order = sorted(zip(docs, library_ids([t for _, t in docs])), key=lambda x: (x[0][0] is not None, x[0][0] or 0))
    start, want = 0, []
    for (i, _), ids in order:
        ids = [*ids, 1]
        want.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert got == want
    index, folder = token_files.write_files(empty, vocabulary("word_bpe_49k.json"))
    assert token_files.read_back(index, folder).count() == 0


def test_sequence_file_is_zero_copy(tmp_path):
    import pyarrow as pa

    path = str(tmp_path / "x.arrows")
    with pa.OSFile(path, "wb") as sink:
        w = token_files.SequenceWriter(sink, 16, False)
        for k in range(100):
            w.add(np.arange(k, dtype="<u4").tobytes())
        w.close()
    f = token_files.SequenceFile(pa.memory_map(path))
    every = np.concatenate([np.arange(k) for k in range(100)])
    assert len(f) == -(-len(every) // 16) and f.ids(777, 1234).tolist() == every[777 : 777 + 1234].tolist()
    assert not f.sequence(3).flags.owndata and f.sequence(len(f) - 1, "mask").sum() == len(every) - 16 * (len(f) - 1)


def test_sequence_file_reads_batch_by_batch(tmp_path):
    import pyarrow as pa

    path = str(tmp_path / "x.arrows")
    with pa.OSFile(path, "wb") as sink:
        w = token_files.SequenceWriter(sink, 16, True)
        for k in range(400):
            w.add(np.arange(k, dtype="<u4").tobytes())
        begins = w.close()
    every = np.concatenate([np.arange(k) for k in range(400)])
    for source in (pa.memory_map(path), pa.OSFile(path, "rb")):
        f = token_files.SequenceFile(source, begins)
        assert len(f) == -(-len(every) // 16) and f.ids(40_000, 9000).tolist() == every[40_000:49_000].tolist()
        assert f.ids(5, 3).tolist() == every[5:8].tolist() and f.sequence(0, "mask").all()
        assert f.sequence(len(f) - 1, "mask").sum() == len(every) - 16 * (len(f) - 1)


def check_packing(docs, rows, size):
    want = {k: [*ids, 2] for k, ids in enumerate(library_ids([t for _, t in docs]))}
    by_doc = Counter((i, len(want[k]), zlib.crc32(np.array(want[k], "<u4").tobytes())) for k, (i, _) in enumerate(docs))
    seq = {}
    for r in rows:
        seq.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    padding = 0
    for parts in seq.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= size
        padding += 0 if at & (at - 1) == 0 else size - at
    total = sum(len(v) for v in want.values())
    assert sum(r["length"] for r in rows) == total and padding == 0
    assert sum(by_doc.values()) == len(docs)
    whole = Counter((r["doc_id"], r["doc_tokens"], r["ids_crc32"]) for r in rows if r["length"] == r["doc_tokens"])
    assert not whole - by_doc


@pytest.mark.parametrize("size,windows", [(64, 3), (4096, 16)])
def test_packing(spark, size, windows):
    docs = [(r[0], r[1]) for r in EDGE] + [(50 + i, t) for i, t in enumerate(MORE)] + [(100 + i, "some words " * (i % 37)) for i in range(150)]
    got = packing.pack(spark.createDataFrame(docs, "doc_id long, text string").repartition(3), vocabulary("word_bpe_49k.json"), packing.PackingPlan(size, windows)).collect()
    check_packing(docs, got, size)


def test_packing_pieces_are_the_ids(spark):
    docs = [(i, f"text number {i} " * (i * 7 % 90)) for i in range(60)]
    ids = dict(zip(range(60), library_ids([t for _, t in docs])))
    for r in packing.pack(spark.createDataFrame(docs, "doc_id long, text string"), vocabulary("word_bpe_49k.json"), packing.PackingPlan(128, 2)).collect():
        own = [*ids[r["doc_id"]], 2]
        assert r["doc_tokens"] == len(own) and zlib.crc32(np.array(own[r["start"] : r["start"] + r["length"]], "<u4").tobytes()) == r["ids_crc32"]


def test_empty_tables(spark, empty):
    from switchlab import _tokenizer_assets

    assert suffix_dedup.dedup(empty).count() == 0
    assert simhash.link_fingerprints(empty).count() == 0
    assert simhash.near_copies(empty).count() == 0
    assert quality_rules.keep_good(empty).count() == 0
    assert packing.pack(empty, vocabulary("word_bpe_49k.json")).count() == 0
    assert byte_bpe.round_trip(empty, vocabulary("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN).count() == 0
    assert topk.search(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0
    assert html_extract.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    schema = docs.columns
    for name, step in corpus_pipeline.STAGES[:-1]:
        out = step(spark, docs, SF)
        assert out.columns == schema, name
        docs = out
    n = docs.count()
    assert 0 < n <= 200
    assert corpus_pipeline.run(spark, SF).select("doc_id").distinct().count() == n

