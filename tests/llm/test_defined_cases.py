"""Cases that the operators define: odd characters, nulls, repeats, long texts, clashing columns, empty tables."""

import base64
import math
import random
import time
from collections import Counter
from itertools import product

import duckdb
import numpy as np
from tagscope import _tokenizer_assets
import tiktoken
from pyspark.sql import functions as F

from tagscope.llm import byte_bpe, decontaminate, html_extract, line_dedup, lm_score, near_dedup, oracles, pii, quality_rules, url_rules
from tests.llm.test_pairs_and_lines import brute_classes, brute_lines


def test_bpe_of_odd_spaces_and_marks():
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    with open(path, "rb") as file:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, file)}
    public = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    coder = byte_bpe.ByteBpe(byte_bpe.read_ranks(path), _tokenizer_assets.PATTERN)
    rng = random.Random(6)
    bits = [" ", "  ", "\n", "\t", "\r", "\x0b", "\x1c", "\x1f", "\x85", "\xa0", " ", "　", "​", "﻿", "word", "Été",
        "don't", "'s", "'", "12", "٣", "!", "...", "中文", "😀", "a" * 60, "\x00", "́", "ß", "ﬁ", "Ǆ", "ʰ", "²", "ª",
        "_"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 14))) for _ in range(4000)]
    for _ in range(2):  # the second time from memory
        got = [[i for part in parts for i in part] for parts in coder.encode(texts)]
        assert got == [public.encode_ordinary(t) for t in texts]
    assert [coder.decode(ids).decode() for ids in got] == texts


def test_bpe_forgets_without_harm(monkeypatch):
    monkeypatch.setattr(byte_bpe, "REMEMBERED", 5)
    pieces = byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    small = byte_bpe.ByteBpe(pieces, _tokenizer_assets.PATTERN)
    for k in range(6):
        text = " ".join(f"word{i} {'x' * 100}{i}" for i in range(k, k + 9))
        assert small.decode([i for parts in small.encode([text]) for part in parts for i in part]).decode() == text


def plain_interpolation(texts):
    """Scores by dictionaries: bigram, unigram and uniform estimates, weights for each doubling of the context's count."""
    begin = lambda words: [None, *words[:-1]]
    part = {i: lm_score.remainder(i) for i, _ in texts}

    def counts(chosen):
        one, two = Counter(), Counter()
        for i, words in texts:
            if chosen(part[i]):
                one.update(words)
                two.update(zip(begin(words), words, strict=True))
        return one, two, sum(one.values())

    def estimates(words, model):
        one, two, total = model
        for before, word in zip(begin(words), words, strict=True):
            seen = one[before]  # None ends each text, and begins it
            yield (seen.bit_length() if seen else 0, two[before, word] / seen if seen else 0.0, one[word] / total, 1 / (len(one) + 1))

    fitted, full = counts(lambda p: p not in (0, 1)), counts(lambda p: p != 1)
    events = {}
    for i, words in texts:
        if part[i] == 0:
            for bucket, *p in estimates(words, fitted):
                events.setdefault(bucket, []).append(p)
    weights = {}
    for bucket in range(max(events) + 30):
        own = events.get(bucket)
        if not own:
            weights[bucket] = weights.get(bucket - 1, [0.0, 0.9, 0.1])
            continue
        w = [0.4, 0.5, 0.1] if bucket else [0.0, 0.9, 0.1]
        for _ in range(60):
            got = [0.0, 0.0, 1e-3]
            for p in own:
                shares = [a * b for a, b in zip(w, p, strict=True)]
                got = [g + s / sum(shares) for g, s in zip(got, shares, strict=True)]
            w = [g / sum(got) for g in got]
        weights[bucket] = w
    return {i: sum(math.log10(sum(a * b for a, b in zip(weights[bucket], p, strict=True))) for bucket, *p in estimates(words, full)) for i, words in texts}


def test_lm_score_against_plain_interpolation(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    texts = [(r["doc_id"], [*r["text"].encode().lower().split(), None]) for r in docs.collect()]
    want = plain_interpolation(texts)
    got = {r["doc_id"]: r["score"] for r in lm_score.score(docs, lm_score.Sizes(1 << 13, 100_000)).collect()}
    # weights come from a histogram of ratios, so they differ a little
    assert all(abs(got[i] - want[i]) < 0.01 * abs(want[i]) for i in want)
    assert abs(sum(got.values()) - sum(want.values())) < 0.002 * abs(sum(want.values()))


def test_lm_sizes_grow_with_the_root():
    small, large = lm_score.Sizes().of(1 << 30), lm_score.Sizes().of(1 << 42)
    assert small == lm_score.Sizes() and large.chunk_tokens == 8 * small.chunk_tokens and large.range_chars == 8 * small.range_chars


def test_counts_are_packed_whole():
    rng = np.random.default_rng(1)
    for a, h in (([], []), ([0, 14, 15, 1 << 40], [14, 0, 3, 15]), (rng.integers(0, 40, 999), rng.integers(0, 3, 999))):
        x, y = lm_score.unpack_counts(lm_score.pack_counts(np.array(a, np.int64), np.array(h, np.int64)))
        assert x.tolist() == list(a) and y.tolist() == list(h)


def test_lm_extra_columns_repeats_and_a_long_text(spark):
    rows = [(1, "a b a b", 5.0, True), (1, "a b a b", 5.0, True), (None, None, None, None), (2, "a b " * 60_000, 1.0, False)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score double, held_out boolean")
    got = lm_score.score(docs, lm_score.Sizes(1000, 5000)).collect()
    assert sorted(r["n_tokens"] for r in got) == [1, 5, 5, 120_001]
    assert len({r["score"] for r in got if r["n_tokens"] == 5}) == 1


def test_personal_data_sql_has_all_kinds(spark):
    texts = [
        "IBAN DE89 3704 0044 0532 0130 00 end", "DE88 3704 0044 0532 0130 00", "ssn 123-45-6789 and 4111 1111 1111 1111", "part 123-45-6789", "ssn 1-123-45-6789", "FR14 2004 1010 0505 0001 3M02 606",
        'token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" a@b.co', "sha1 of it: 04dbebab91ab85687d33eeaaf9ac699e1188f962",
            "password: Zx9Zx9Zx9Zx9Zx9Zx9Zx9", "key " + "a" * 600 + "1", "", None, "GB82 WEST 1234 5698 7654 32, +49 30 1234567",
        "the token of this commit 04dbebab91ab85687d33eeaaf9ac699e1188f962", "ZZ%02d370400440532013000 x" % next(n for n in range(100) if int(f"3704004405320130003535{n:02}") % 97 == 1),
    ]
    docs = spark.createDataFrame([*enumerate(texts), (3, "repeated id a@b.co"), (None, "null id 10.0.0.1")], "doc_id long, text string")
    found = {r["doc_id"]: {k.name: r[f"n_{k.name}"] for k in pii.KINDS if r[f"n_{k.name}"]} for r in pii.find_personal_data(docs.where("doc_id is not null and doc_id <> 3")).collect()}
    assert found == {0: {"iban": 1}, 1: {}, 2: {"card": 1, "ssn": 1}, 4: {}, 5: {"iban": 1}, 6: {"email": 1, "secret": 1},
        7: {}, 8: {"secret": 1}, 9: {}, 10: {}, 11: {}, 12: {"iban": 1, "phone": 1}, 13: {}, 14: {"iban": 1}}
    assert pii.find_personal_data(docs).count() == len(texts) + 2 and pii.find_personal_data(docs.where("false")).count() == 0
    table = docs.where("doc_id is not null and text <> 'repeated id a@b.co'").toPandas()
    con = duckdb.connect()
    con.register("documents", table)
    want = {r[0]: r[1] for r in con.execute(f"select doc_id, spans from ({oracles.PERSONAL_DATA})").fetchall()}
    told = pii.find_personal_data(spark.createDataFrame(table.where(table.notna(), None)).select(F.col("doc_id").cast("long"), F.col("text")))
    assert {r["doc_id"]: r["spans"] for r in told.select("doc_id", pii.spelled(F.col("spans")).alias("spans")).collect()} == want


def test_context_moves_scores(spark):
    docs = spark.createDataFrame([(1, "call +1 555 123 4567"), (2, "total +1 555 123 4567"), (3, "+1 555 123 4567")], "doc_id long, text string")
    score = {r["doc_id"]: r["spans"][0]["score"] for r in pii.find_personal_data(docs).collect()}
    assert score[1] > score[3] > score[2]


def test_line_spans_of_long_texts_take_linear_time(spark):
    lines = [f"line {i % 500}" for i in range(120_000)]
    docs = spark.createDataFrame([(1, "\n".join(lines)), (2, "\n".join(lines[:70_000])), (3, "\n".join(f"own {i}" if i % 5 == 4 else f"line {i % 500}" for i in range(60_000)))],
        "doc_id long, text string")
    began = time.perf_counter()
    got = {r["doc_id"]: r["text"] for r in line_dedup.line_dedup(docs).collect()}
    assert time.perf_counter() - began < 30
    assert got[1] == "\n".join(lines[:500]) and got[2] == ""
    assert got[3] == brute_lines([(r["doc_id"], r["text"]) for r in docs.collect()])[3]


def test_one_url_many_times_and_rules_that_disagree(spark):
    rules = [("a.net", "/x", "allow"), ("A.net", "/x", "block"), ("a.net", "/", "allow"), ("net", "/", "block")]
    rows = [(None, "http://b.a.net/x1", "r", "h"), (1, None, "r", "h")] + [(2, "http://a.net/y", "r", "h")] * 50 + [(k, f"http://s{k % 90}.net/{'z' * (k % 7)}", "r", "h") for k in range(400)]
    pages = spark.createDataFrame(rows, "page_id long, url string, rule string, host string")
    got = url_rules.judge_urls(pages, url_rules.rule_table(spark, rules)).collect()
    assert len(got) == len(rows)
    told = {(r["page_id"], r["host"]): (r["rule"], r["verdict"]) for r in got}
    assert told[None, "b.a.net"][1] == "block" and told[2, "a.net"] == ("a.net/", "allow") and told[1, ""] == (None, "allow")
    assert all(v == "block" for (k, h), (_, v) in told.items() if h.startswith("s"))
    assert url_rules.judge_urls(pages.where("false"), url_rules.rule_table(spark, rules)).count() == 0
    assert url_rules.judge_urls(pages, url_rules.rule_table(spark, [])).where("verdict <> 'allow'").count() == 0


def test_learned_conjunctions_in_order():
    rng = random.Random(2)
    rows = []
    for _ in range(3000):
        row = {f: rng.random() for f in quality_rules.FEATURES}
        row["bad"] = (row["symbol_share"] >= 0.8 and row["mean_word"] <= 0.4) or row["upper_share"] >= 0.9
        rows.append(row)
    rules = quality_rules.learn(rows)
    assert len(rules) >= 2 and any(len({f for f, _, _ in r}) >= 2 for r in rules)
    caught = [any(quality_rules._holds(r, x) for r in rules) for x in rows]
    assert sum(c and x["bad"] for c, x in zip(caught, rows, strict=True)) > 0.85 * sum(x["bad"] for x in rows)
    assert sum(c and not x["bad"] for c, x in zip(caught, rows, strict=True)) < 0.03 * sum(not x["bad"] for x in rows)


def test_the_first_rule_that_holds_decides(spark):
    rules = [(("n_words", ">=", 12.0), ("symbol_share", ">=", 0.5)), (("n_words", ">=", 12.0),)]
    docs = spark.createDataFrame([(1, "# " * 12 + "#"), (2, "w%d " * 11), (3, " ".join(f"w{i}" for i in range(20)))], "doc_id long, text string")
    assert {r["doc_id"]: r["rule"] for r in quality_rules.judge(docs, rules).select("_row.doc_id", "rule").collect()} == {1: 0, 2: 0, 3: 2}


def test_labels_that_disagree_and_repeat(spark):
    texts = [f"{'good words all along the road number' if i % 2 else '# $ % & | < > * #'} {' '.join(f'w{i}x{j}' for j in range(12))}" for i in range(400)]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)] + [(0, texts[0])] * 30, "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)] + [(0, 1), (0, 0), (0, 0)], "doc_id long, quality int")
    rules = quality_rules.learn_from_labels(docs, labels)
    told = {r["doc_id"]: r["kept"] for r in quality_rules.judge(docs, rules).select("_row.doc_id", "kept").collect()}
    assert rules and all(told[i] == bool(i % 2) for i in range(400))


def test_pages_of_odd_kind(spark):
    rows = [(1, "u", "<p>" + "deep <b>" * 3000 + "end", "t"), (1, "u", "<div>" * 2000 + "<p>low text that stands far below all of it</p>",
        "t"), (None, None, None, None), (2, "u", '<p class="x>foo bar</p>', "t"), (3, "u", "<p>a\xa0b &nbsp; c</p>",
        "t")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = html_extract.main_text(pages).collect()
    assert len(got) == len(rows) and html_extract.main_text(pages.where("false")).count() == 0
    said = {r["page_id"]: r["text"] for r in got if r["page_id"] not in (1,)}
    assert said[None] == "" and "<" not in said[2] and "\xa0" not in said[3]


def test_pages_are_parsed_in_linear_time():
    for odd in ('<a "x ', "<b><i></u>", "<div></span>", "<svg><g>", "<td><b>", "</b>", "<b>"):
        seconds = []
        for n in (3000, 24000):
            began = time.perf_counter()
            html_extract.features(html_extract.parse(odd * n)[0])
            seconds.append(time.perf_counter() - began)
        assert seconds[1] < 30 * max(seconds[0], 0.005), odd


def test_decoding_is_the_likeliest():
    blocks, _ = html_extract.parse("<div><p>a</p><ul><li>b</li><li>c</li></ul></div><p>d")
    for seed in range(20):
        odds = np.random.default_rng(seed).normal(0, 2, len(blocks))
        likely = lambda kept: sum(-np.logaddexp(0, -o if k else o) for o, k in zip(odds, kept, strict=True))
        choices = [c for c in product([True, False], repeat=len(blocks)) if c[0] and all(c[b.parent.index] or not c[b.index] for b in blocks[1:])]
        assert abs(likely(html_extract.decode(blocks, odds)) - max(map(likely, choices))) < 1e-9


def near_rows(docs, width=5):
    return {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dedup.near_duplicates(docs, near_dedup.NearDedup(shingle=width)).collect()}


def test_prefixes_meet_whatever_matches():
    config = near_dedup.NearDedup()
    assert 8 <= config.min_match <= config.coords * 0.8**config.hashes
    rng = random.Random(3)
    for _ in range(300):
        df = {i: rng.randint(2, 9) for i in range(80)}
        a, b = (set(rng.sample(range(80), config.coords)) for _ in range(2))
        first = lambda x: set(sorted(x, key=lambda i: (df[i], i))[: len(x) - (config.min_match - 1)])
        assert len(a & b) < config.min_match or first(a) & first(b)


def test_a_large_group_of_near_copies(spark):
    """Over a thousand texts around one, of which many link with few: more than a block, and more than a list's share."""
    rng = random.Random(17)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    base, rows = [word() for _ in range(90)], []
    for n in range(1300):
        own = list(base)
        for _ in range(rng.choice((0, 1, 1, 2, 3, 4, 6))):
            own[rng.randrange(len(own))] = word()
        rows.append((n, " ".join(own)))
    rows += [(2000 + n, " ".join(word() for _ in range(60))) for n in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert near_rows(docs) == brute_classes(rows, 5, 80)


def test_a_chain_of_half_alike_texts(spark):
    """Texts that share half of their words with the next one link with nothing; those that share nine tenths are one class."""
    rng = random.Random(21)
    words = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(9000)]
    half = [(n, " ".join(words[40 * n : 40 * n + 80])) for n in range(200)]
    tenth = [(500 + n, " ".join(words[12 * n : 12 * n + 160])) for n in range(300)]
    docs = spark.createDataFrame(half + tenth, "doc_id long, text string")
    got = near_rows(docs)
    assert got == brute_classes(half + tenth, 5, 80)
    assert len({got[n][1] for n, _ in half}) == 200 and len({got[n][1] for n, _ in tenth}) == 1


def test_a_passage_in_all_texts_and_long_ones(spark):
    rng = random.Random(22)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    passage = [word() for _ in range(40)]
    rows = []
    for n in range(0, 400, 2):
        own = [word() for _ in range(rng.randint(20, 90))] + passage
        rows += [(n, " ".join(own)), (n + 1, " ".join([*own[:-1], word()]) if n % 4 else " ".join(word() for _ in range(50)))]
    long = [word() for _ in range(30_000)]
    rows += [(900, " ".join(long)), (901, " ".join(long[:29_000])), (902, " ".join(long[:20_000]))]
    docs = spark.createDataFrame([(*r, "x", 1) for r in rows], "doc_id long, text string, doc string, token int")
    assert near_rows(docs.select("doc", "doc_id", "text", "token")) == brute_classes(rows, 5, 80)


def test_bpe_extra_columns_and_repeats(spark):
    pieces = byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    docs = spark.createDataFrame([(1, "a b", [7], "x"), (1, "a b", [8], "y"), (None, None, None, None), (2, "long word " * 50_000, [1], "z")], "doc_id long, text string, ids array<int>, data string")
    got = byte_bpe.encode(docs, pieces, _tokenizer_assets.PATTERN).collect()
    assert sorted(len(r["ids"]) for r in got)[:3] == [0, 2, 2] and len(got) == 4
    told = byte_bpe.round_trip_digests(docs, pieces, _tokenizer_assets.PATTERN).collect()
    assert sorted(r["n_tokens"] for r in told)[:3] == [0, 2, 2]


def test_contamination_in_long_texts_and_by_repeated_items(spark):
    rng = random.Random(4)
    item = "Maria buys 12 apples for 3 dollars each and sells 5 of them to Peter for 4 dollars. How much does Maria have left today?"
    filler = " ".join("".join(rng.choice("abcdefgh") for _ in range(5)) for _ in range(60_000))
    docs = spark.createDataFrame([(1, filler + " " + item + " " + filler), (2, filler), (3, item), (3, item), (None, None)], "doc_id long, text string")
    items = spark.createDataFrame([(1, item), (1, item), (2, item), (None, item), (4, None)], "item_id long, text string")
    told = [(r["doc_id"], r["contaminated"]) for r in decontaminate.judged(docs, items).collect()]
    assert sorted(told, key=repr) == sorted([(1, True), (2, False), (3, True), (3, True), (None, False)], key=repr)
    assert {r["items"] for r in decontaminate.judged(docs, items).where("contaminated").collect()} == {"1,2"}


def test_personal_data_in_very_long_texts(spark):
    docs = spark.createDataFrame([(1, "word " * 200_000 + "mail a@b.co token = 04dbebab91ab85687d33eeaaf9ac699e1188f962"), (2, "a" * 500_000), (3, "1-" * 200_000)], "doc_id long, text string")
    began = time.perf_counter()
    got = {r["doc_id"]: (r["n_email"], r["n_secret"]) for r in pii.find_personal_data(docs).collect()}
    assert got == {1: (1, 1), 2: (0, 0), 3: (0, 0)} and time.perf_counter() - began < 30
