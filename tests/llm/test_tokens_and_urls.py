"""Byte-level BPE (5), token counts (9) and URL rules (10) against the libraries and plain loops."""

import hashlib
import random
import re
import struct
import time
from collections import Counter

from graphdigest import _tokenizer_assets
import pytest
import tiktoken
from tokenizers import Tokenizer

from graphdigest.llm import sp_bpe, token_counts, url_filter

RNG = random.Random(4)
ODD = [
    None, "", " ", "\n", "a  b", "a   b\n\n c", "a\n b \n\n\nc d\n", " a b", "a ", "it's I'LL 's't", "<|endoftext|>a<|endoftext|>b", "aaaa" * 60, "日本語 한국어 😀👍🏽 ð", "\x00\x1c\x85 \u2028q\r\n",
    chr(0x558) + "x " + chr(0x11DE0) + "1", "".join(RNG.choice("abcdefghij") for _ in range(4000)), "".join(chr(RNG.choice([RNG.randrange(32, 127), RNG.randrange(0x80, 0x3000), RNG.randrange(0x10000, 0x1FFFF)])) for _ in range(3000)), "word " * 5000,
]
FORM = "doc_id long, text string, k string, t string, n_tokens long"


def frame(spark, texts=ODD):
    return spark.createDataFrame([(i, t, "clash", "clash", -1) for i, t in enumerate([*texts, *texts[:3]])], FORM)


def test_encoding_is_tiktokens(spark):
    ranks = sp_bpe.read_ranks(sp_bpe.default_path())
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = {r["doc_id"]: r for r in sp_bpe.round_trip(frame(spark)).collect()}
    assert len(got) == len(ODD) + 3
    for i, t in enumerate([*ODD, *ODD[:3]]):
        ids = own.encode_ordinary(t or "")
        assert got[i]["n_tokens"] == len(ids)
        assert got[i]["ids_sha256"] == hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest()
        assert got[i]["decoded_sha256"] == hashlib.sha256((t or "").encode()).hexdigest()


def test_general_interface_round_trips(spark):
    rows = sp_bpe.decode_ids(sp_bpe.encode_texts(frame(spark))).collect()
    assert all(bytes(r["decoded"]).decode() == (r["text"] or "") for r in rows)
    assert sp_bpe.round_trip(frame(spark, []).limit(0)).count() == 0


def test_counts_are_the_librarys(spark):
    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    got = {r["doc_id"]: r for r in token_counts.count_tokens(frame(spark)).collect()}
    for i, t in enumerate([*ODD, *ODD[:3]]):
        n = len(lib.encode(t or "", add_special_tokens=False).ids)
        assert (got[i]["n_tokens"], got[i]["n_bytes"], got[i]["over_limit"]) == (n, len((t or "").encode()), n > 1024)
    assert token_counts.count_tokens(frame(spark, []).limit(0)).count() == 0


def test_a_small_memory_is_begun_anew():
    count = token_counts.Counter(_tokenizer_assets.path("byte_bpe_50k.json"))
    count.sums.most = 5
    texts = [" ".join(f"w{i}x{j}" for j in range(30)) for i in range(5)]
    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert count(texts) == [len(e.ids) for e in lib.encode_batch(texts, add_special_tokens=False)] and count(texts[:1]) == count(texts)[:1]


@pytest.mark.parametrize("url,want", [
    (None, ("", "", None, "allow")), ("no scheme", ("", "", None, "allow")), ("http://WWW.Example.COM/en/71?x", ("www.example.com", "/en/71", "example.com/en/7", "allow")),
    ("http://a.com/en/", ("a.com", "/en/", "com/en/", "block")), ("http://com/en/9#x", ("com", "/en/9", "com/en/", "block")), ("http://xcom/en/9", ("xcom", "/en/9", None, "allow")),
    ("http://example.net/de/8", ("example.net", "/de/8", "example.net/de/8", "block")), ("http://m.example.net/de/7", ("m.example.net", "/de/7", "net/de/", "allow")), ("x://h?a=://b/c", ("h", "", None, "allow")),
    ("http://a.org/fr/1?utm_source=feed", ("a.org", "/fr/1", None, "block")), ("http://10.1.2.3/x", ("10.1.2.3", "/x", None, "block")), ("http://a.org/es", ("a.org", "/es", None, "allow")),
])
def test_verdicts(url, want):
    rules = url_filter.SITE_RULES + url_filter.PATTERN_RULES
    judge = url_filter.Judge(rules, url_filter.build_index(rules, {}))
    host, path, rule, _, verdict = judge(url)
    assert (host, path, rule, verdict) == want


def test_index_changes_no_verdict(spark):
    words = ["com", "en", "net", "de", "8", "7", "example", "a", "utm_source=feed", "page=2&ref=x", "login", "org", "es"]
    urls = [f"http://{'.'.join(RNG.choices(words, k=RNG.randint(1, 3)))}/{'/'.join(RNG.choices(words, k=RNG.randint(0, 3)))}?{RNG.choice(words)}" for _ in range(400)]
    rules = url_filter.SITE_RULES + url_filter.PATTERN_RULES
    every = url_filter.Judge(rules, {"": list(range(len(rules)))})
    df = spark.createDataFrame([(i, u, "x") for i, u in enumerate([*urls, None])], "page_id long, url string, host string")
    got = {r["page_id"]: tuple(r)[1:] for r in url_filter.judge_urls(df).collect()}
    assert got == {i: every(u) for i, u in enumerate([*urls, None])}
    assert url_filter.judge_urls(df.limit(0)).count() == 0
    few = url_filter.Judge(rules, url_filter.build_index(rules, {"com": 9, "en": 1}))
    for u in urls:
        few(u)
    assert few.tried < every.tried


def test_long_unbroken_texts_are_counted_in_time():
    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    count = token_counts.Counter(_tokenizer_assets.path("byte_bpe_50k.json"))
    rng = random.Random(4)
    letters = lambda n, kinds: "".join(rng.choices(kinds, k=n))
    for text in (letters(20_000, "abcdefghijklmnopqrstuvwxyz"), "a" * 30_001, "ab" * 9_000 + "a", letters(9_000, "aab"), letters(5_000, "é中ßa"), "x " + letters(4_000, "et") + " y"):
        assert count([text]) == [len(library.encode(text, add_special_tokens=False).ids)]
    text, began = letters(1 << 20, "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ"), time.time()
    assert count([text]) == [len(library.encode(text, add_special_tokens=False).ids)] and time.time() - began < 30


def test_many_rules_try_few():
    rng = random.Random(8)
    names = ["".join(rng.choices("bcdfgklmnprst", k=6)) for _ in range(6000)]
    rules = [url_filter.site_rule("block", f"{a}.example/{b}/") for a, b in zip(names[:3000], names[3000:])] + [url_filter.pattern_rule("block", n, rf"/{n}/\d+", (n,)) for n in names[:3000]] + list(url_filter.PATTERN_RULES)
    assert all(r.tokens for r in rules)
    urls = [f"https://w.{rng.choice(names)}.example/{rng.choice(names)}/{rng.choice(names)}/{i}" for i in range(3000)] + ["http://10.0.0.1/x", "http://a.b/x.zip", "http://a.b/login", "http://a.b/exe.zipper", None, "10.0.0.1"]
    counts = Counter(t for u in urls for t in set(url_filter.TOKEN.findall((u or "").lower())))
    judge = url_filter.Judge(rules, url_filter.build_index(rules, counts))
    got = [judge(u)[4] for u in urls]
    assert judge.tried < 0.002 * len(rules) * len(urls)
    for u, verdict in list(zip(urls, got))[-46:]:
        host, path = url_filter.host_and_path(u)
        fits = [r for r in rules if re.search(r.pattern, f"{host}\n{path}" if r.site else (u or "").lower())]
        assert verdict == ("block" if fits else "allow"), u
    assert got[-6:] == ["block", "block", "block", "allow", "allow", "allow"]
