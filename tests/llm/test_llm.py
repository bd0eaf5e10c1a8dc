"""The training-data operators against brute force, round trips and planted cases, with odd inputs."""

import hashlib
import os
import random
import zlib
from collections import Counter, defaultdict

from cellstream import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from cellstream.llm import entries as llm_entries
from cellstream.llm import bpe, components, context_tree, encoding, fingerprints, langid, licenses, neardup, packing, quality, sharding, urls

WORD = _tokenizer_assets.path("word_bpe_49k.json")
SF = "/root/testdata/sf0.001"
RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
ODD = [None, "", " \n\t ", "a", "un.\nLe | x |", "It's they'RE 12ab £5 ﬁ é ΣΣ", "same text here", "same text here", "\x1c\x1d z", "<|endoftext|> x", "x" * 5000, "a b " * 3000]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key long, body string"


def docs(spark, texts, langs=None):
    rows = [(i, t, (langs or ["en"] * len(texts))[i], "s", len(t or ""), 7, "clash") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


def prose(seed, n, words=("the", "of", "and", "house", "river", "stone", "green", "walk", "quick", "under", "over", "light")):
    r = random.Random(seed)
    return " ".join(r.choice(words) + str(r.randint(0, 40)) for _ in range(n))


def test_byte_encoding_equals_the_library(spark):
    import tiktoken

    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.rank_codec(RANKS).ids, special_tokens={})
    got = {r["doc_id"]: r for r in encoding.encode_column(docs(spark, ODD), "doc_id", "text", RANKS, _tokenizer_assets.PATTERN, with_ids=True, keep=3).collect()}
    assert len(got) == len(ODD)
    for i, t in enumerate(ODD):
        ids = enc.encode_ordinary(t or "")
        assert got[i]["ids"] == ids and got[i]["n_tokens"] == len(ids)
        assert got[i]["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert got[i]["decoded_sha256"] == hashlib.sha256((t or "").encode()).hexdigest()
    made = spark.createDataFrame([(1, enc.encode_ordinary("round trip é"))], "k long, ids array<int>")
    assert bytes(encoding.decode_ids(made, "k", "ids", RANKS).first()["decoded"]).decode() == "round trip é"


def test_rank_queue_on_very_long_pretokens():
    import tiktoken

    c = bpe.rank_codec(RANKS)
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=c.ids, special_tokens={})
    r = random.Random(4)
    for t in ("a" * 20_000, "".join(r.choice("abc") for _ in range(5000)), "".join(r.choice("thenandisofing") for _ in range(9000))):
        assert c.encode([t.encode()])[0] == enc._encode_single_piece(t)
    bits = bpe.RankBitmap(50_000)
    for x in (49_999, 64, 4096, 3):
        bits.add(x)
    order = []
    while (x := bits.first()) >= 0:
        order.append(x)
        bits.discard(x)
    assert order == [3, 64, 4096, 49_999]


def test_word_pieces_equal_the_library(spark):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(WORD)
    got = defaultdict(list)
    for r in packing.token_pieces(docs(spark, ODD), "doc_id", "text", WORD, 64, keep=2).collect():
        got[r["doc_id"]].append(r)
    for i, t in enumerate(ODD):
        ids = tok.encode(t or "", add_special_tokens=False).ids + [0]
        own = sorted(got[i], key=lambda r: r["piece"])
        assert [r["start"] for r in own] == list(range(0, len(ids), 64))
        for r in own:
            part = ids[r["start"] : r["start"] + 64]
            assert r["length"] == len(part) and r["ids_crc32"] == zlib.crc32(b"".join(x.to_bytes(4, "little") for x in part))


def test_packing_is_gapless_and_tight(spark):
    texts = [prose(i, 1 + i * 7 % 160) for i in range(120)] + ["same words"] * 60
    out = packing.pack_documents(docs(spark, texts), "doc_id", "text", WORD, 128).collect()
    rows = defaultdict(list)
    for r in out:
        rows[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in rows.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 128
    total = sum(r["length"] for r in out)
    assert len({(r["doc_id"], r["piece"]) for r in out}) == len(out) and len(rows) <= -(-total // 128) * 1.02 + 1


def brute_bins(lengths, capacity):
    best = len(lengths)

    def go(rest, bins):
        nonlocal best
        if len(bins) >= best:
            return
        if not rest:
            best = len(bins)
            return
        seen = set()
        for i, room in enumerate(bins):
            if room >= rest[0] and room not in seen:
                seen.add(room)
                go(rest[1:], bins[:i] + [room - rest[0]] + bins[i + 1 :])
        go(rest[1:], bins + [capacity - rest[0]])

    go(sorted(lengths, reverse=True), [])
    return best


def test_dominance_keeps_the_optimum():
    r = random.Random(5)
    for _ in range(120):
        lengths = [r.randint(1, 20) for _ in range(r.randint(1, 9))]
        fixed, rest = packing.dominance_reduction(dict(Counter(lengths)), 20)
        left = [x for x, n in rest.items() for _ in range(n)]
        assert sorted(left + [x for g, n in fixed for x in g * n]) == sorted(lengths)
        assert sum(n for _, n in fixed) + brute_bins(left, 20) == brute_bins(lengths, 20)
        for pattern, _ in packing.pack_histogram(dict(Counter(lengths)), 20):
            assert sum(pattern) <= 20


def test_reduction_goes_past_open_lengths_and_fit_by_sequence_is_tight():
    r = random.Random(3)
    even = Counter(r.randint(1, 2048) for _ in range(20000))
    fixed, rest = packing.dominance_reduction(dict(even), 2048)
    assert sum(len(g) * n for g, n in fixed) > 10000  # a first open length does not end it
    for counts, slack in ((even, 1.01), (Counter(r.randint(300, 899) for _ in range(20000)), 1.02), (Counter(), 1)):
        got: Counter = Counter()
        for pattern, n in packing.pack_histogram(dict(counts), 2048):
            assert sum(pattern) <= 2048
            for x in pattern:
                got[x] += n
        assert got == counts
        used = sum(n for _, n in packing.pack_histogram(dict(counts), 2048))
        assert used <= -(-sum(x * n for x, n in counts.items()) // 2048) * slack


def test_near_duplicates_equal_brute_force(spark):
    base = [prose(i, 120) for i in range(12)]
    texts = list(base) + ODD
    r = random.Random(3)
    for t in base[:8]:
        for edits in (1, 2, 5, 25):
            w = t.split()
            for _ in range(edits):
                w[r.randrange(len(w))] = "edit" + str(r.randrange(99))
            texts.append(" ".join(w))
    texts += [base[0] + " " + prose(99, 300), base[0]]
    sets = {}
    for i, t in enumerate(texts):
        w = (t or "").split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else {("", i if t is not None and t.strip() != t else "")}
    parent = list(range(len(texts)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            wordless = not (texts[i] or "").split() or not (texts[j] or "").split()
            same = (texts[i] or "") == (texts[j] or "")
            if same or not wordless and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    got = {x["doc_id"]: x for x in neardup.near_duplicates(docs(spark, texts), "doc_id", "text").collect()}
    assert {i: got[i]["class_id"] for i in got} == {i: find(i) for i in range(len(texts))}
    assert all(x["keep"] == (x["class_id"] == i) for i, x in got.items())


def test_dart_signatures_estimate_weighted_jaccard():
    import numpy as np

    elements = np.arange(1, 61, dtype=np.uint64)
    a, b = np.ones(60), np.ones(60)
    a[:20], b[40:] = 3.0, 0.25
    sig = neardup.dart_signatures(np.concatenate((elements, elements)), np.concatenate((a, b)), np.array([60, 60]), 2000)
    assert abs((sig[0] == sig[1]).mean() - np.minimum(a, b).sum() / np.maximum(a, b).sum()) < 0.04


def test_components(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, 101), (5, 5), (200, 200), (None, 3)]
    got = {r["node"]: r["component"] for r in components.connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert got == {i: 0 for i in range(61)} | {100: 100, 101: 100, 200: 200}
    assert components.connected_components(spark.createDataFrame([], "a long, b long"), "a", "b").count() == 0


def test_languages_and_code_switching(spark):
    vocab = {"aa": ["thing", "with", "house", "there"], "bb": ["enfant", "eaux", "ouest", "loin"], "cc": ["schule", "keit", "zwischen", "ung"]}
    r = random.Random(1)
    texts, langs = [], []
    for i in range(90):
        lang = ("aa", "bb", "cc")[i % 3]
        texts.append(" ".join(r.choice(vocab[lang]) for _ in range(30)))
        langs.append(lang)
    texts += [None, "123 !!", ""]
    langs += ["aa", "bb", None]
    out = {x["doc_id"]: x for x in langid.identify_languages(docs(spark, texts, langs), "doc_id", "text", "lang", per_label=20).collect()}
    assert all(out[i]["lang_pred"] == langs[i] for i in range(90))
    assert [out[i]["lang_pred"] for i in (90, 91, 92)] == ["und"] * 3 and all(0 <= x["score"] <= 1 for x in out.values())
    assert out[5]["held_out"] == (zlib.crc32(b"5") % 4 == 2)
    chain = langid.train([(t, lang) for t, lang in zip(texts[:60], langs[:60], strict=True)])
    mixed = " ".join(["thing", "house", "there", "with"] * 3 + ["schule", "zwischen", "keit", "ung"] * 3)
    labels = langid.label_texts(docs(spark, [mixed]), "doc_id", "text", chain, with_words=True).first()["word_langs"]
    assert labels == ["aa"] * 12 + ["cc"] * 12
    empty = docs(spark, ["x"], [None]).limit(0)
    assert langid.identify_languages(empty, "doc_id", "text", "lang").count() == 0


def test_forward_backward_is_exact():
    import itertools

    import numpy as np

    g = np.random.default_rng(2)
    scores, move = g.normal(size=(1, 4, 3)), g.normal(size=(3, 3))
    got = langid.forward_backward(scores, np.array([4]), move)[0]
    want, total = np.zeros((4, 3)), 0
    for path in itertools.product(range(3), repeat=4):
        w = np.exp(sum(scores[0, t, path[t]] for t in range(4)) + sum(move[path[t], path[t + 1]] for t in range(3)))
        total += w
        for t in range(4):
            want[t, path[t]] += w
    assert np.allclose(got, want / total, atol=1e-6)


def test_shards(spark):
    r = random.Random(8)
    texts = ["x" * r.randint(0, 400) for _ in range(300)] + ["dup"] * 100 + [None]
    rows = sharding.shard_documents(docs(spark, texts), "doc_id", "text", 8).collect()
    by = defaultdict(list)
    for x in rows:
        assert x["size"] == len((texts[x["doc_id"]] or "").encode()) + 1 and x["text_crc32"] == zlib.crc32((texts[x["doc_id"]] or "").encode())
        by[x["shard"]].append((x["slot"], x["doc_id"], x["size"]))
    total = sum(x["size"] for x in rows)
    last = -1
    for s in range(8):
        slots = sorted(by[s])
        assert [a for a, _, _ in slots] == list(range(len(slots)))
        assert [d for _, d, _ in slots] == list(range(last + 1, last + 1 + len(slots)))
        last += len(slots)
        assert abs(sum(z for _, _, z in slots) - total / 8) <= 401
    assert sharding.shard_documents(docs(spark, ["x"]).limit(0), "doc_id", "text", 8).count() == 0
    same = sharding.shard_documents(docs(spark, ["x"] * 40).withColumn("doc_id", F.lit(1)), "doc_id", "text", 8)
    assert same.select("shard", "slot").distinct().count() == 40


@pytest.mark.skipif(not os.path.isdir(SF), reason="tables are not here")
@pytest.mark.parametrize("name", ["op4_shard", "op5_urls", "op8_quality"])
def test_query_equals_its_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = llm_entries.queries()[name](spark, SF)
    columns = sorted(df.columns)
    want = con.sql(f"select {', '.join(columns)} from ({llm_entries.oracle_sql()[name]})").fetchall()
    assert sorted(str([x[c] for c in columns]) for x in df.collect()) == sorted(str(list(x)) for x in want)


def test_url_verdicts_and_aliases(spark):
    rules = [urls.parse_rule(*r) for r in [("block", "com/en/"), ("allow", "example.com/en/7"), ("block", "org/es/")]]
    link = lambda u: f'<head><link rel="canonical" href="{u}"></head>'
    rows = [
        (1, "http://a.COM/en/1", ""), (2, "http://x.net/p", link("http://a.COM/en/1")), (3, "http://y.net/q", '<META http-equiv=refresh content="0; url=http://x.net/p">'),
        (4, "https://www.example.com/en/77?x", link("http://x.net/p")), (5, "http://z.net/", link("/other")), (6, None, None), (7, "nothing", "x"), (8, "http://b.org/es/?q", None),
        (9, "http://w.net/#frag", ""), (10, "http://w.net/", link("http://b.org/es/")), (11, "http://notcom/en/", ""), (1, "http://a.COM/en/1", ""),
    ]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit("clash"))
    out = urls.filter_pages(pages, "page_id", "url", "html", rules)
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in out.collect()}
    assert out.count() == 12
    assert got[1] == ("a.com", "/en/1", "com/en/", "block") and got[2][2:] == (None, "block") and got[3][2:] == (None, "block")
    assert got[4][2:] == ("example.com/en/7", "allow") and got[5][3] == "allow" and got[6] == ("", "", None, "allow") == got[7]
    assert got[8][3] == got[9][3] == got[10][3] == "block" and got[11][3] == "allow"


def brute_quality(t):
    import re

    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    seen = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    covered = {k for i in range(len(w) - 4) if seen[tuple(w[i : i + 5])] > 1 for k in range(i, i + 5)}
    lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(covered)


def test_quality_counts_and_divergence(spark):
    texts = [*ODD, "a b c d e f a b c d e x y", "l1\nl1\nl2 #*\n\n\nl1", "p q r s t " * 40] + [prose(i, 200) for i in range(30)] + [prose(77, 200).upper().replace(" ", "!!! ")]
    rows = {r["doc_id"]: r for r in quality.judge_quality(docs(spark, texts), "doc_id", "text", "lang").collect()}
    for i, t in enumerate(texts):
        assert tuple(rows[i][c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == brute_quality(t), t
        n, repeat = rows[i]["n_words"], rows[i]["n_repeat_words"]
        assert rows[i]["base_failed"] == (n < 10 or 100 * repeat > 20 * n)
    last = len(texts) - 1
    assert all(rows[i]["kept"] for i in range(last - 30, last)) and not rows[last]["kept"]


def test_fingerprints(spark):
    texts = [prose(i, 150) for i in range(60)] + [None, "", "ab", prose(0, 150)]
    out = fingerprints.fingerprint_documents(docs(spark, texts), "doc_id", "text", low=0.01, high=0.5)
    rows = {r["doc_id"]: r for r in out.collect()}
    assert len(rows) == len(texts) and rows[0]["fingerprint"] == rows[len(texts) - 1]["fingerprint"]
    for i, t in enumerate(texts):
        t, after = t or "", texts[i - 1] or ""
        third = len(t) // 3
        assert rows[i]["edited_sha256"] == hashlib.sha256((t[: len(t) - third] + after[:third]).encode()).hexdigest()
        assert rows[i]["n_chars"] == len(t) and 0 <= rows[i]["near_next"] <= 1
    far = [r for i, r in rows.items() if 0 < i < 60]
    assert sum(r["near_edited"] for r in far) > 3 * sum(r["near_next"] for r in far)
    assert fingerprints.fingerprint_documents(docs(spark, ["x"]).limit(0), "doc_id", "text").count() == 0


def test_fingerprints_know_texts_by_rare_terms(spark):
    # every word is in 0.5 % of the texts
    texts = [" ".join(f"w{i // 2}x{j}" for j in range(60)) + f" end{i}" for i in range(400)]
    rows = fingerprints.fingerprint_documents(docs(spark, texts), "doc_id", "text").collect()
    assert not any(r["fingerprint"].startswith("=") for r in rows)
    assert sum(r["near_edited"] > 0 for r in rows) > 360


def test_fingerprints_of_copies_that_are_a_third_of_the_rows(spark):
    r = random.Random(5)
    texts = [" ".join(f"v{r.randint(0, 1999)}" for _ in range(60)) for _ in range(100)]
    rows = fingerprints.fingerprint_documents(docs(spark, texts + texts[:1] * 50), "doc_id", "text").collect()
    copies = [x for x in rows if x["doc_id"] == 0 or x["doc_id"] >= 100]
    assert len(copies) == 51 and len({x["fingerprint"] for x in copies}) == 1
    assert all(x["near_edited"] > 0 for x in copies)


def brute_tree(train, text, depth):
    """Context-tree weighting by its recursion over sets of symbols."""
    import math

    def kt(a, b):
        return math.lgamma(a + 0.5) + math.lgamma(b + 0.5) - math.lgamma(a + b + 1) - math.log(math.pi)

    def grams(t):
        s = b"\n" * depth + b"".join(w + b" " for w in t.lower().split()) + b"\n"
        return [s[i : i + depth + 1] for i in range(len(s) - depth)]

    counts = defaultdict(lambda: [0, 0])
    kids = defaultdict(set)
    for t in train:
        for g in grams(t):
            for k in range(8):
                node, bit = (1 << k) | g[-1] >> (8 - k), g[-1] >> (7 - k) & 1
                for d in range(depth + 1):
                    ctx = g[depth - d : depth]
                    counts[ctx, node][bit] += 1
                    if d:
                        kids[ctx[1:], node].add(ctx)

    memo = {}

    def weighted(ctx, node):
        if (ctx, node) not in memo:
            own = kt(*counts[ctx, node])
            if len(ctx) < depth:
                below = sum(weighted(c, node) for c in kids[ctx, node])
                own = max(own, below) + math.log1p(math.exp(-abs(own - below))) - math.log(2)
            memo[ctx, node] = own
        return memo[ctx, node]

    total = 0.0
    for g in grams(text):
        for k in range(8):
            node, bit = (1 << k) | g[-1] >> (8 - k), g[-1] >> (7 - k) & 1
            estimate, path = 0.5, []
            for d in range(depth + 1):
                ctx = g[depth - d : depth]
                if (ctx, node) in counts:
                    a = counts[ctx, node]
                    estimate = (a[bit] + 0.5) / (sum(a) + 1)
                    below = sum(weighted(c, node) for c in kids[ctx, node])
                    path.append((estimate, math.exp(min(700, kt(*a) - below)) if d < depth else None))
                else:
                    path.append((estimate, 0.0))
            mixed = path[-1][0]
            for e, ratio in reversed(path[:-1]):
                mixed = (ratio * e + mixed) / (ratio + 1)
            total += math.log10(mixed)
    return total


def test_context_tree_equals_recursion(spark, monkeypatch):
    import math

    texts = [prose(i, 25) for i in range(14)] + [None, "", "New words only", prose(3, 25)]
    got = {r["doc_id"]: r for r in context_tree.score_texts(docs(spark, texts), "doc_id", "text", block_bytes=900).collect()}
    out = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in range(len(texts))}
    train = [(texts[i] or "").encode() for i in out if not out[i]]
    seen = Counter(w for t in train for w in t.lower().split())
    n, v, end = sum(seen.values()) + len(train), len(seen) + 1, len(train)
    for i, t in enumerate(texts):
        tokens = (t or "").lower().split()
        base = sum(math.log10((seen[w.encode()] + 1) / (n + v + 1)) for w in tokens) + math.log10((end + 1) / (n + v + 1))
        assert got[i]["held_out"] == out[i] and got[i]["n_tokens"] == len(tokens) + 1 and got[i]["train_tokens"] == n
        assert got[i]["n_known"] == 1 + sum(seen[w.encode()] > 0 for w in tokens)
        assert got[i]["base_score"] == pytest.approx(base, abs=1e-9)
        assert got[i]["score"] == pytest.approx(brute_tree(train, (t or "").encode(), context_tree.DEPTH), abs=1e-6)
    assert context_tree.score_texts(docs(spark, ["x"]).limit(0), "doc_id", "text").count() == 0


def test_context_tree_has_at_least_six_bytes_of_context(spark):
    texts = [prose(i, 12, ("abcdefg", "xbcdefh")) for i in range(10)]
    got = {r["doc_id"]: r["score"] for r in context_tree.score_texts(docs(spark, texts), "doc_id", "text").collect()}
    train = [t.encode() for i, t in enumerate(texts) if zlib.crc32(str(i).encode()) % 7 != 2]
    for i, t in enumerate(texts):
        assert got[i] == pytest.approx(brute_tree(train, t.encode(), context_tree.DEPTH), abs=1e-6)
    assert context_tree.DEPTH >= 6


def test_context_tree_groups_and_blocks_change_nothing(spark):
    texts = [prose(i, 40) for i in range(20)] + [None, "", "x" * 3000, "a b c " * 400, "a", "Été ΣΣ"]
    rows = docs(spark, texts).union(docs(spark, texts[:2]))
    whole, split = ({(r["doc_id"], r["n_tokens"]): r["score"] for r in context_tree.score_texts(rows, "doc_id", "text", **p).collect()} for p in ({}, {"block_bytes": 300, "group_entries": 20}))
    assert whole.keys() == split.keys() and len(whole) == len(texts)
    assert all(split[k] == pytest.approx(whole[k], rel=1e-9) for k in whole)


def test_context_tree_counts_a_block_once_however_its_file_is_read(spark, tmp_path, monkeypatch):
    held = []
    monkeypatch.setattr(context_tree, "written", lambda df, label, real=context_tree.written: held.append((label, out := real(df, label))) or out)
    texts = [prose(i, 300) for i in range(120)]
    path = str(tmp_path / "documents.parquet")
    docs(spark, texts).coalesce(1).write.option("parquet.block.size", 1 << 14).option("parquet.page.size", 1 << 12).option("parquet.page.size.row.check.min", 1).parquet(path)
    found = []
    for size in ("128m", "16k"):
        spark.conf.set("spark.sql.files.maxPartitionBytes", size)
        try:
            rows = spark.read.parquet(path)
            tasks = rows.rdd.getNumPartitions()
            held.clear()
            scores = {r["doc_id"]: r["score"] for r in context_tree.score_texts(rows, "doc_id", "text").collect()}
            found.append((tasks, sum(r["n"] for label, t in held if label == "counts" for r in t.select("n").collect()), scores))
        finally:
            spark.conf.unset("spark.sql.files.maxPartitionBytes")
    (one, few, whole), (many, more, cut) = found
    assert many > one and more == few and cut == whole


def test_context_tree_keeps_wide_keys_beside_a_null_key(spark):
    wide = 2**53 + 1
    rows = spark.createDataFrame([(wide, "a b"), (None, "a c"), (wide + 1, None)], "doc_id long, text string")
    got = context_tree.score_texts(rows, "doc_id", "text").collect()
    assert {(r["doc_id"], r["n_tokens"]) for r in got} == {(wide, 3), (None, 3), (wide + 1, 1)}
    assert all(r["held_out"] is not None and r["score"] < 0 for r in got)


def test_licenses_and_inheritance(spark):
    apache = "Licensed under the Apache License, Version 2.0."
    rows = [
        (0, apache, "a/LICENSE"), (1, "int main", "a/src/x.c"), (2, f"word river\n{prose(1, 80)}\nReleased under the MIT License.\nmore", "a/src/y.c"), (3, "nothing", "b/z.c"),
        (4, None, "a/src/deep/n.c"), (5, "This work is licensed under the GNU General Public License, version 3.", "a/src/deep/COPYING"), (6, "plain", None), (7, "", "a/w.c"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, path string").withColumn("license", F.lit("clash"))
    got = {r["doc_id"]: r for r in licenses.scan_licenses(df, "doc_id", "text", F.col("path")).collect()}
    assert {i: got[i]["effective"] for i in got} == {0: "Apache-2.0", 1: "Apache-2.0", 2: "MIT", 3: None, 4: "GPL-3.0", 5: "GPL-3.0", 6: None, 7: "Apache-2.0"}
    assert got[1]["inherited_from"] == "a/LICENSE" and got[4]["inherited_from"] == "a/src/deep/COPYING" and got[2]["inherited_from"] is None


def test_licenses_weigh_all_terms_by_their_texts(spark):
    import math
    import re

    line = "This is licensed under the Apache License, Version 2.0 as it was on that day"
    filler = "this is as it was on that day and the rest"
    texts = [line, *(f"{filler} word{i}" for i in range(60)), "Licensed under the Apache License, Version 2.0"]
    rows = [(i, t, f"d{i}/a.txt") for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, path string")
    got = {r["doc_id"]: r for r in licenses.scan_licenses(df, "doc_id", "text", F.col("path")).collect()}
    terms = [re.findall(licenses._TERM, t.lower()) for t in texts]
    seen = Counter(w for t in terms for w in set(t))
    vector = lambda t: {w: k * (math.log((1 + len(texts)) / (1 + seen[w])) + 1) for w, k in Counter(t).items()}
    norm = lambda v: math.sqrt(sum(x * x for x in v.values()))
    a, b = vector(terms[0]), vector(terms[-1])
    want = sum(x * b.get(w, 0) for w, x in a.items()) / norm(a) / norm(b)
    assert want > 0.6 and got[0]["license"] == "Apache-2.0" and got[0]["license_file"]
    assert got[0]["score"] == pytest.approx(want, abs=1e-9)


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    vocab = {"aa": ["thing", "with", "house", "there", "stone", "river"], "bb": ["enfant", "eaux", "ouest", "loin", "reine", "vague"]}
    r = random.Random(1)
    texts, langs = [], []
    for i in range(40):
        lang = ("aa", "bb")[i % 2]
        texts.append(" ".join(r.choice(vocab[lang]) + r.choice(["", "s", "en"]) for _ in range(60)))
        langs.append(lang)
    texts += [texts[0], texts[1], "too short", None, "12 34 " * 30, "one two three four five " * 30]
    langs += ["aa", "bb", "aa", "aa", "bb", "aa"]
    docs(spark, texts, langs).write.parquet(str(tmp_path / "documents.parquet"))
    before = spark.read.parquet(str(tmp_path / "documents.parquet"))
    now = before
    for _, stage in corpus_pipeline.STAGES[:-1]:
        now = stage(spark, now, str(tmp_path))
        assert now.columns == before.columns
    assert sorted(x["doc_id"] for x in now.collect()) == list(range(40))
    assert {x["doc_id"] for x in corpus_pipeline.run(spark, str(tmp_path)).collect()} == set(range(40))


def test_near_duplicates_of_repeated_passages_nulls_and_blocks(spark):
    """Weighted: occurrences count; small blocks give the same classes; no key and no rows are defined."""
    r = random.Random(8)
    base = prose(1, 60).split()
    texts = []
    for edits in [0, 1, 2, 3, 4, 6, 8, 10, 12, 14, 16, 18] * 4:
        w = list(base)
        for _ in range(edits):
            w[r.randrange(len(w))] = "x" + str(r.randrange(10**6))
        texts.append(" ".join(w))
    texts += ["same line of five words here " * 40, "same line of five words here " * 36, "same line of five words here " * 10]
    bags = []
    for t in texts:
        w = t.split()
        bags.append(Counter(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))))
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if sum((bags[i] & bags[j]).values()) >= 0.8 * sum((bags[i] | bags[j]).values()):
                a, b = root[i], root[j]
                root = [min(a, b) if x in (a, b) else x for x in root]
    small = neardup.near_duplicates(docs(spark, texts), "doc_id", "text", early=1, block=(3, 5))
    assert [x["class_id"] for x in sorted(small.collect(), key=lambda x: x["doc_id"])] == root
    odd = docs(spark, texts[:3]).withColumn("doc_id", F.when(F.col("doc_id") < 2, F.col("doc_id")))
    got = neardup.near_duplicates(odd.union(odd.limit(1)), "doc_id", "text").collect()
    assert len(got) == 4 and [x["keep"] for x in got if x["doc_id"] is None] == [True]
    assert neardup.near_duplicates(docs(spark, ["x"]).limit(0), "doc_id", "text").count() == 0


def test_long_texts_are_one_chain():
    import numpy as np

    r = random.Random(5)
    chain = langid.train([(" ".join(r.choice(v) for _ in range(40)), name) for name, v in (("aa", ["thing", "with", "house"]), ("bb", ["enfant", "eaux", "ouest"])) for _ in range(8)])
    texts = [" ".join(r.choice(["thing", "eaux", "with", "ouest", "zzz"]) for _ in range(n)) for n in (10_000, 700, 3, 256, 257)] + ["", "12"]
    short, long = (langid.Labeller(chain, 1000, stretch, 10**7)(texts, "und", True) for stretch in (64, 10**6))
    for a, b in zip(short, long, strict=True):
        assert a[0] == b[0] and a[1] == pytest.approx(b[1], abs=1e-5) and a[3] == b[3]
    assert len(long[0][2]) == 10_000 and np.isclose(long[-1][1], 0)


def test_next_texts_for_wide_and_skewed_ids(spark):
    ids = [-(2**63), 5, 2**63 - 1, 10**15, *range(100, 160), 7, 7, None]
    rows = spark.createDataFrame([(x, f"text {i}") for i, x in enumerate(ids)], "doc_id long, text string")
    for per in (3, 10**6):
        got = {r["body"]: r["after"] for r in fingerprints.next_texts(rows, "doc_id", "text", rows_per_bucket=per).collect()}
        texts = {f"text {i}": x for i, x in enumerate(ids)}
        assert len(got) == len(ids)
        keyed = [t for t in got if texts[t] is not None]
        assert all(texts[got[t]] is None or texts[got[t]] <= texts[t] or texts[t] == min(x for x in ids if x is not None) for t in keyed)
        start, seen = "text 2", set()
        while start not in seen:
            seen.add(start)
            start = got[start]
        assert len(seen) == len(ids)


def test_fingerprints_equal_a_plain_i_match(spark):
    """Lexicon and subsets by plain Python over the same hashes."""
    texts = [prose(i, 30) for i in range(30)] + [None, "", "only once", prose(3, 30)]
    rows = docs(spark, texts)
    n = len({t or "" for t in texts})
    seen = Counter(w for t in {t or "" for t in texts} for w in set(t.lower().split()))
    held = {w for w, c in seen.items() if c > 1 and 0.0005 * n < c <= 0.3 * n}
    got = {r["doc_id"]: r for r in fingerprints.fingerprint_documents(rows, "doc_id", "text", high=0.3).collect()}
    hashes = {r["w"]: [r["g"][s] for s in range(6)] + [r["h"]] for r in spark.createDataFrame([(w,) for w in held], "w string").select("w", F.xxhash64("w").alias("h"), F.array(*[F.pmod(F.xxhash64(F.xxhash64("w"), F.lit(s)), F.lit(12 << s)) for s in fingerprints.SCALES]).alias("g")).collect()}

    def groups(t):
        own = {w for w in (t or "").lower().split() if w in held}
        return [frozenset(w for w in own if hashes[w][i] == g) for i in range(6) for g in range(12)] if own else t or ""

    for i in range(len(texts)):
        for j in range(i):
            assert (got[i]["fingerprint"] == got[j]["fingerprint"]) == (groups(texts[i]) == groups(texts[j]))
        parts = got[i]["fingerprint"].split(".")
        if not isinstance(groups(texts[i]), str):
            assert [bool(p) for p in parts] == [bool(g) for g in groups(texts[i])] and {len(p) for p in parts} <= {0, 16}


def test_relative_links_and_hot_urls(spark):
    def resolve(base, ref):
        return spark.range(1).select(urls._resolved(F.lit(base), F.lit(ref)).alias("u")).first()["u"]

    from urllib.parse import urljoin

    for base in ("http://a.org/b/c/d?q", "http://a.org", "https://a.org/x/"):
        for ref in ("7", "../en/7", "?id=3", "/top", "//other.org/x", "http://z.org/", "./e", "g/../h", "../../../up", "a/..", "other.html#f"):
            assert resolve(base, ref) == urljoin(base if base != "http://a.org" else base + "/", ref), (base, ref)
    assert resolve("http://a.org/x", "mailto:me") is None and resolve("nothing", "7") is None
    pages = [(i, "http://x.example.com/en/5#a") for i in range(40)] + [(50, None), (51, "http://x.example.com/fr/5"), (52, "http://x.example.com/en/5")]
    html = {51: '<link rel="canonical" href="../en/5">'}
    frame = spark.createDataFrame([(i, u, html.get(i)) for i, u in pages], "page_id long, url string, html string")
    got = {r["page_id"]: r["verdict"] for r in urls.filter_pages(frame, "page_id", "url", "html", [urls.parse_rule("block", "com/en/")]).collect()}
    assert len(got) == 43 and got[50] == "allow" and got[51] == "block" and got[0] == got[52] == "block"
    assert urls.filter_pages(frame.limit(0), "page_id", "url", "html", [urls.parse_rule("block", "com/en/")]).count() == 0


def test_quality_tells_null_from_empty_language_and_empty_tables(spark):
    rows = docs(spark, ["the of and " * 40, "12 34 56 78 " * 30] * 2, ["", None] * 2)
    got = {r["doc_id"]: r["class_distance"] for r in quality.judge_quality(rows, "doc_id", "text", "lang").collect()}
    assert all(x == pytest.approx(0, abs=1e-6) for x in got.values())  # each language is its own reference
    assert quality.judge_quality(rows.limit(0), "doc_id", "text", "lang").count() == 0


def test_pipeline_rows_without_and_with_repeated_ids(spark, tmp_path):
    import corpus_pipeline

    texts = [prose(i, 60) for i in range(6)]
    rows = [(None, texts[0], "en", "s", 1), (None, texts[1], "en", "s", 1), (7, texts[2], "en", "s", 1), (7, texts[3], "en", "s", 1), (8, texts[2], "en", "s", 1)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "d"))
    kept = corpus_pipeline.neardup_stage(spark, spark.read.parquet(str(tmp_path / "d")), "").collect()
    assert sorted(r["text"] for r in kept) == sorted(texts[:4])
