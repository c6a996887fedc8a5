import base64
import hashlib
import html
import math
import random
import re
from collections import Counter

import numpy as np
from tagscope import _tokenizer_assets
import pytest
import tiktoken

from tagscope.llm import byte_bpe, chat_format, html_extract, lm_score, pii, queries, url_rules

SF = "/root/testdata/sf0.001"
ODD = [None, "", " ", "\n\n  x", "naïve café 😀 𝔘nicode\u0000\ufeff", "<|endoftext|> don't  DON'T", "a" * 3000, "١٢٣ 中文字", "\u2581x ▁", "aaa\r\n\tbbb   "]


@pytest.fixture(scope="module")
def pieces():
    return byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))


def test_bpe_equals_the_public_encoder(spark, pieces):
    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as file:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, file)}
    coder = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").union(spark.createDataFrame([(-i - 1, t) for i, t in enumerate(ODD)], "doc_id long, text string"))
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    encoded = byte_bpe.encode(docs, pieces, _tokenizer_assets.PATTERN)
    assert {r["doc_id"]: r["ids"] for r in encoded.collect()} == {i: coder.encode_ordinary(t) for i, t in texts.items()}
    assert {r["doc_id"]: bytes(r["data"]).decode() for r in byte_bpe.decode(encoded, pieces).collect()} == texts
    for r in byte_bpe.round_trip_digests(docs, pieces, _tokenizer_assets.PATTERN).collect():
        ids = coder.encode_ordinary(texts[r["doc_id"]])
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(texts[r["doc_id"]].encode()).hexdigest()
    assert byte_bpe.encode(docs.where("false"), pieces, _tokenizer_assets.PATTERN).count() == 0


def plain_article(page):
    inner = re.search(r"<article>(.*?)(?:</article>|<footer|$)", page, re.S)[1]
    parts = [re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]+>", "", x.replace("<br>", " ")))).strip() for x in re.split(r"</?p>|</?h1>", inner)]
    return "\n\n".join(x for x in parts if x)


def test_main_text_of_given_pages(spark):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    want = {r["page_id"]: plain_article(r["html"]) for r in pages.collect()}
    got = {r["page_id"]: (r["text"], r["n_chars"]) for r in html_extract.main_text(pages).collect()}
    assert got == {i: (t, len(t)) for i, t in want.items()}
    odd = spark.createDataFrame([(1, None, None), (1, None, ""), (None, "u", "<p>"), (2, "u", "a &lt; b")], "page_id long, url string, html string")
    assert html_extract.main_text(odd).count() == 4


def test_main_text_of_unseen_layouts():
    rng, right, wrong = random.Random(99), 0, 0
    forest = html_extract.trained()
    for _ in range(60):
        page, truth = html_extract.example_page(rng)
        numbers = re.findall(r'<[a-z0-9]+ data-n="(\d+)"', page)
        blocks, runs = html_extract.parse(page)
        own = [b for b in blocks if b.tag not in ("html", "body")]
        name = {b.index: n for b, n in zip(own, numbers, strict=True)}
        kept = html_extract.decode(blocks, forest.log_odds(html_extract.features(blocks)))
        for block, run in runs:
            ok = kept[block] == truth.get(name.get(block, ""), True)
            right, wrong = right + ok * len(run), wrong + (not ok) * len(run)
    assert right > 0.97 * (right + wrong)


def test_decoding_never_contradicts():
    blocks, _ = html_extract.parse("<div><p>a</p><div><p>b</p></div></div><p>c")
    for seed in range(50):
        odds = np.random.default_rng(seed).normal(0, 3, len(blocks))
        kept = html_extract.decode(blocks, odds)
        assert all(kept[b.parent.index] or not kept[b.index] for b in blocks[1:])


def test_lm_score_against_counts(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").union(spark.createDataFrame([(-1, None), (-2, ""), (None, "the the")], "doc_id long, text string"))
    texts = [(r["doc_id"], (r["text"] or "").encode().lower().split() + [None]) for r in docs.collect()]
    seen = Counter(t for i, words in texts if lm_score.remainder(i) != 1 for t in words)
    total, kinds = sum(seen.values()), len(seen)
    want = {i: (lm_score.remainder(i) == 1, len(w), sum(seen[t] > 0 for t in w), total, sum(math.log10((seen[t] + 0.5) / (total + 0.5 * (kinds + 1))) for t in w)) for i, w in texts}
    rows = lm_score.score(docs, lm_score.Sizes(1 << 12, 40_000)).collect()
    assert len(rows) == len(texts)
    for r in rows:
        assert tuple(r)[:5] == want[r["doc_id"]][:4] [:0] + (r["doc_id"], *want[r["doc_id"]][:4])
        assert abs(r["base_score"] - want[r["doc_id"]][4]) < 1e-6 and math.isfinite(r["score"])
    held = [r for r in rows if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)
    again = {r["doc_id"]: r["score"] for r in lm_score.score(docs, lm_score.Sizes(1 << 14, 10_000)).collect()}
    assert all(abs(again[r["doc_id"]] - r["score"]) < 1e-6 for r in rows)
    assert lm_score.score(docs.where("false")).count() == 0


def test_expectation_maximisation_finds_the_mixture():
    bins = lm_score._BINS
    strong, weak = 8 * lm_score.STEPS + 1 + 20 * lm_score.STEPS, 8 * lm_score.STEPS + 1
    events = np.array([(5 * bins + strong) * bins + weak, (5 * bins + 0) * bins + weak])
    weights = lm_score.fit_weights(events, np.array([900.0, 100.0]))
    assert weights[5, 0] > 0.85 and abs(weights.sum(1) - 1).max() < 1e-9 and weights[0, 0] == 0


def test_packed_numbers():
    for x in ([], [0], [1, 255, 256, 2**63], list(range(1000))):
        assert lm_score.unpack(lm_score.pack(np.array(x, np.uint64))).tolist() == x


def plain_verdict(url, rules):
    rest = url.split("://", 1)[1] if url and "://" in url else ""
    found = re.match(r"([^/?#]*)([^?#]*)", rest)
    host, path = found[1].translate(str.maketrans(url_rules._UPPER, url_rules._LOWER)), found[2]
    fits = [(len(h + p), h + p, v) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fits, default=None)
    return host, path, best[1] if best else None, best[2] if best else "allow"


def test_url_rules_against_plain_matching(spark):
    rng = random.Random(4)
    hosts = ["net", "a.net", "b.a.net", "example.com", "x.example.com", "EXAMPLE.org", "xexample.com", "", "com"]
    paths = ["", "/", "/en/", "/en/x", "/de/y?q=/en/", "/fr#z", "/en", "//en/"]
    rules = queries.URL_RULES + [("a.net", "/en/", "allow"), ("a.net", "/", "allow"), ("a.net", "/en/x", "block"), ("com", "/de/", "block"), ("x.example.com", "/", "allow")]
    urls = [f"{rng.choice(['http', 'https'])}://{rng.choice(hosts)}{rng.choice(paths)}" for _ in range(200)] + [None, "", "nothing", "://", "a://b://c/d"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: tuple(r)[1:] for r in url_rules.judge_urls(pages, url_rules.rule_table(spark, rules)).collect()}
    assert got == {i: plain_verdict(u, rules) for i, u in enumerate(urls)}
    assert {r["verdict"] for r in url_rules.judge_urls(pages, url_rules.rule_table(spark, rules).where("false")).collect()} == {"allow"}


def test_escaping_is_reversible():
    for text in ("", "<|end|>", "<\\|end|>", "<<||", "<\\\\|", "</s>[INST] ok [/INST]", "a<|turn|>b<|says|>", "<"):
        hidden = chat_format.escape(text)
        assert "<|" not in hidden and chat_format.unescape(hidden) == text


def test_chat_round_trip_and_mask(spark):
    with open(_tokenizer_assets.path("byte_bpe_50k.json"), "rb") as file:
        data = file.read()
    rows = [(1, 0, "user", "hi <|end|> there"), (1, 1, "assistant", "😀 ok%%%<|says|>"), (1, 2, "assistant", ""),
        (1, 3, None, None), (2, None, "system", "x"), (2, 5, "assistant", "</s>[INST]"), (2, 5, "assistant", "</s>[INST]"),
        (None, 0, "assistant", "é")]
    table = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat_format.conversation_digests(table, data).collect()}
    for conv in (1, 2, None):
        turns = [(r[2] or "", r[3] or "") for r in rows if r[0] == conv]
        loss = "".join(t for role, t in turns if role == "assistant")
        assert got[conv]["n_turns"] == len(turns)
        assert got[conv]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode()).hexdigest()
        assert (got[conv]["loss_chars"], got[conv]["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    formatted = chat_format.format_conversations(table, data).where("conv_id = 1").collect()[0]
    assert len(formatted["ids"]) == len(formatted["loss_mask"]) and any(formatted["loss_mask"])
    assert list(chat_format.read_turns(formatted["text"])) == [(r[2] or "", r[3] or "") for r in rows if r[0] == 1]
    assert chat_format.conversation_digests(table.where("false"), data).count() == 0


def test_a_long_conversation_is_one_row(spark):
    with open(_tokenizer_assets.path("byte_bpe_50k.json"), "rb") as file:
        data = file.read()
    turns = [(7, i, "user" if i % 2 else "assistant", f"turn {i} of many " * 400) for i in range(400)]
    table = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")
    row = chat_format.format_conversations(table, data).collect()
    assert len(row) == 1 and len(row[0]["text"]) > 2 << 20 and len(row[0]["ids"]) == len(row[0]["loss_mask"])
    assert list(chat_format.read_turns(row[0]["text"])) == [(r, t) for _, _, r, t in turns]
    told = chat_format.conversation_digests(table, data).collect()
    loss = "".join(t for _, _, r, t in turns if r == "assistant")
    assert [(r["n_turns"], r["loss_chars"], r["loss_sha256"]) for r in told] == [(400, len(loss), hashlib.sha256(loss.encode()).hexdigest())]


BASE = [
    ("email", re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+"), lambda m: True),
    ("ip", re.compile(r"[0-9]+(?:\.[0-9]+){3}"), lambda m: all(int(x) <= 255 for x in m.split("."))),
    ("card", re.compile(r"[0-9](?:[\x20-]?[0-9])+"), lambda m: 12 <= len(re.sub(r"\D", "", m)) <= 19 and luhn(re.sub(r"\D", "", m))),
    ("phone", re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"), lambda m: 9 <= len(re.sub(r"\D", "", m)) <= 15),
]


def luhn(digits):
    return sum(int(c) if i % 2 == 0 else (int(c) * 2 - 9 if int(c) > 4 else int(c) * 2) for i, c in enumerate(reversed(digits))) % 10 == 0


def test_base_spans_against_plain_patterns(spark):
    rng = random.Random(8)
    bits = ["a@b.co", "x_@y.org", "@", "..", "1.2.3.4", "300.1.1.1", "1.2.3.4.5.6.7.8", "4111 1111 1111 1111",
        "4111-1111-1111-1111", "41111111111111112", "+1 (555) 123-4567", "+12", "é😀", " ", "-", "a.b@c", "+", "007.0.00.1",
        "%%@z.w"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(1, 9))) for _ in range(400)] + [None, ""]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in pii.find_personal_data(docs).collect():
        text = texts[r["doc_id"]] or ""
        want = sorted((m.start(), k, m.end()) for k, (_, p, ok) in enumerate(BASE) for m in p.finditer(text) if ok(m[0]))
        assert [(s["start"], s["kind"], s["end"]) for s in r["spans"] if s["kind"] < pii.BASE_KINDS] == want, text


def test_checked_and_contextual_kinds(spark):
    texts = ["IBAN DE89 3704 0044 0532 0130 00 end", "DE88 3704 0044 0532 0130 00", "ssn 123-45-6789", "part 123-45-6789", "serial ssn 123-45-6789", "1" * 300_000 + "@" + "a" * 100_000]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = {r["doc_id"]: [pii.KINDS[s["kind"]].name for s in r["spans"]] for r in pii.find_personal_data(docs).collect()}
    assert "iban" in found[0] and "iban" not in found[1] and "ssn" in found[2] and "ssn" not in found[3] and found[5] == []
    out = pii.masked(spark.createDataFrame([(1, "mail a@b.co now", 7), (2, None, 8)], "doc_id long, text string, spans int"))
    assert out.columns == ["doc_id", "text", "spans"] and sorted(map(tuple, out.collect())) == [(1, "mail <email> now", 7), (2, None, 8)]


def test_ibans_beside_other_upper_case(spark):
    german, french = "DE89370400440532013000", "FR14 2004 1010 0505 0001 3M02 606"
    other = next(f"ZZ{n:02}370400440532013000" for n in range(100) if int(f"3704004405320130003535{n:02}") % 97 == 1)
    texts = [f"{german} BIC COBADEFFXXX", "DE89 3704 0044 0532 0130 00 30 EUR", f"{german} {french}", f"NO12 {german}", f"{other} BIC AB", f"{german}A", "DE88 3704 0044 0532 0130 00 30 EUR"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = {r["doc_id"]: [texts[r["doc_id"]][s["start"] : s["end"]] for s in r["spans"] if pii.KINDS[s["kind"]].name == "iban"] for r in pii.find_personal_data(docs).collect()}
    assert [found[i] for i in range(len(texts))] == [[german], ["DE89 3704 0044 0532 0130 00"], [german, french], [german], [other], [], []]
    hidden = {r["doc_id"]: r["text"] for r in pii.masked(docs).collect()}
    assert hidden[0] == "<iban> BIC COBADEFFXXX" and "<iban> <iban>" == hidden[2]


def test_siblings_count_in_any_number():
    for n in (3, 63, 64, 500):
        blocks, _ = html_extract.parse("<article>" + "<p>some text</p>" * n + "<div>x</div></article>")
        x = html_extract.features(blocks)
        position, before, alike = x[-2][-3:]
        assert alike == n and abs(position - (n - 1) / n) < 1e-9 and before > 0


@pytest.mark.parametrize("long", html_extract.LONG)
def test_main_text_among_many_siblings(long):
    rng, right, wrong = random.Random(123), 0, 0
    forest = html_extract.trained()
    for _ in range(6):
        page, truth = html_extract.example_page(rng, long)
        blocks, runs = html_extract.parse(page)
        own = [b for b in blocks if b.tag not in ("html", "body")]
        name = {b.index: n for b, n in zip(own, re.findall(r'<[a-z0-9]+ data-n="(\d+)"', page), strict=True)}
        kept = html_extract.decode(blocks, forest.log_odds(html_extract.features(blocks)))
        for block, run in runs:
            ok = kept[block] == truth.get(name.get(block, ""), True)
            right, wrong = right + ok * len(run), wrong + (not ok) * len(run)
        assert max(len(b.kids) for b in blocks) >= 48
    assert right > 0.97 * (right + wrong)


@pytest.mark.parametrize("odd", ['<svg width="1"/>', "<math/>", '<svg><path d="M1"/>', "<math><mi>x", "<button>",
    "<select><option>a", "<object/>", "<noscript/>", "<iframe>", '<iframe src="x"/>', "<textarea>", "<template>",
    "<title/>"])
def test_odd_tags_cut_nothing(odd):
    said = lambda page: [run for _, run in html_extract.parse(page)[1]]
    assert said(f"<p>one {odd}</p><p>two</p></body><svg></svg><div>three</div>")[-2:] == ["two", "three"]


def test_text_of_embedded_elements_is_seen():
    said = lambda page: [run for _, run in html_extract.parse(page)[1]]
    assert said('<p>so <math><mi>x</mi><mo>=</mo><mn>1</mn></math> and <svg><g><path d="M1"/></g><text>a</text><text>b</text></svg> end</p>') == ["so x=1 and a b end"]
    assert said("<p>press <button>here</button> now</p>") == ["press here now"]
    assert said("<div><object><p>instead</p></object><noscript>plain</noscript></div>") == ["instead", "plain"]
    assert said("<p>a<script>var t='</p>';</script>b<style>p{}</style>c<textarea>x</textarea>d<script>to the end") == ["abcd"]
    assert said("<p>a <svg><text>b<p>c</svg> d") == ["a b", "c d"]
