"""BPE, token counts, rules, URL filters: exact against definitions or SQL."""

import hashlib
import re
import tracemalloc

import duckdb
import numpy as np
from stlake import _tokenizer_assets
import pytest
from compare import assert_same, tables
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from stlake.llm import bpe, packing, queries, rules, urls, wordpiece

BYTE_BPE = _tokenizer_assets.path("byte_bpe_50k.json")
WORD_BPE = _tokenizer_assets.path("word_bpe_49k.json")
TEXT = st.lists(st.sampled_from([*"abexth .,!?'\n\t", "  ", "'s", "12", "é", "ü", "中", "😀", "<|endoftext|>", " ", "ing", "the ", "----", "\r\n"]), max_size=40).map("".join) | st.text(max_size=60)


@pytest.fixture(scope="module")
def reference():
    return Tokenizer.from_file(BYTE_BPE)


@given(text=TEXT)
@settings(max_examples=400, deadline=None)
def test_bpe_equals_the_library(reference, text):
    c = bpe.codec(BYTE_BPE)
    ids = reference.encode(text, add_special_tokens=False).ids
    assert np.frombuffer(c.encode(text), dtype="<u4").tolist() == ids
    assert "".join(c.decode_stream(ids, block=3)) == reference.decode(ids, skip_special_tokens=False)


@pytest.mark.parametrize("text", ["a" * 3000, "=-" * 1500, " " * 2000, "the" * 1500, "ab" * 2000])
def test_bpe_of_one_long_pretoken(reference, text):
    c = bpe.codec(BYTE_BPE)
    assert np.frombuffer(c.encode(text), dtype="<u4").tolist() == reference.encode(text, add_special_tokens=False).ids


SPACED = st.lists(st.sampled_from([" ", "  ", "   ", "\n", "\n ", " \n \n", "\t", "a", "the", "b.", "x" * 70, "中文", "'ll", "12", "\u3000", "<|endoftext|>"]), max_size=60).map("".join)


@given(text=SPACED, window=st.integers(1, 40))
@settings(max_examples=400, deadline=None)
def test_bpe_windows_change_nothing(reference, text, window):
    c = bpe.codec(BYTE_BPE)
    c.window, before = window, c.window
    try:
        assert np.frombuffer(c.encode(text), dtype="<u4").tolist() == reference.encode(text, add_special_tokens=False).ids
    finally:
        c.window = before


@st.composite
def merge_lists(draw):
    """Merge lists over three bytes, each merge of parts made before it."""
    made, pairs = [b"a", b"b", b"c"], []
    for _ in range(draw(st.integers(1, 9))):
        x, y = draw(st.sampled_from(made)), draw(st.sampled_from(made))
        if x + y not in made:
            made.append(x + y)
            pairs.append((x, y))
    return pairs


@given(merge_lists(), st.lists(st.sampled_from(b"abc"), max_size=40).map(bytes), st.lists(st.sampled_from(b"abc"), max_size=12).map(bytes))
@settings(max_examples=1500, deadline=None)
def test_lookahead_suffices(pairs, data, more):
    """Boundaries further back than the lookahead are the same whatever follows, by the definition of merging."""
    m = bpe.Merges.of(b"abc", pairs)

    def ends(d):
        return set(np.cumsum([len(m.bytes_of[i]) for i in m.define(d)]).tolist())

    final = len(data) - m.lookahead
    assert {e for e in ends(data) if e <= final} == {e for e in ends(data + more) if e <= final}
    assert bpe.Transducer(m).encode(data + more) == m.define(data + more)


@given(merge_lists(), st.lists(st.sampled_from(b"abc"), min_size=1, max_size=300).map(bytes))
@settings(max_examples=300, deadline=None)
def test_emitted_ids_stay(pairs, data):
    """Byte by byte, with what is kept cut at every call, the ids are those of the definition."""
    m = bpe.Merges.of(b"abc", pairs)
    t, out = bpe.Transducer(m), []
    for c in data:
        out += t.feed(bytes([c]))
        assert len(t.lasts) <= t.keep + 1
    assert out + t.finish() == m.define(data)


NEW = "".join(map(chr, (0x1C89, 0x1C8A, 0xA7CB, 0x558, 0x88F, 0xC5C, 0x3D000, 0x3FC3F, 0x10D4A, 0x11DD9, 0x10FFFF, 0x378)))


@given(text=st.lists(st.sampled_from([*NEW, "a", " ", "1", ".", "the ", "\n"]), max_size=20).map("".join))
@settings(max_examples=300, deadline=None)
def test_new_code_points_are_classed_as_by_the_library(reference, words_of, text):
    ids = reference.encode(text, add_special_tokens=False).ids
    assert np.frombuffer(bpe.codec(BYTE_BPE).encode(text), dtype="<u4").tolist() == ids
    assert packing.ids_of(packing.encoder(BYTE_BPE), BYTE_BPE, text).tolist() == ids
    c, want = wordpiece.counter(WORD_BPE), words_of(text)
    assert c.count(text) == (sum(c.automaton.greedy(w + "\0", c.starts, c.inner) for w in want), len(want))


def test_lookahead_of_the_given_list():
    m = bpe.codec(BYTE_BPE).m
    assert m.longest <= m.lookahead <= 2 * m.longest


def test_late_parts_are_refused():
    with pytest.raises(ValueError, match="stands before"):
        bpe.Merges.of(b"ab", [(b"ab", b"a"), (b"a", b"b")])


@pytest.mark.parametrize("unit", ["a", "word and ", " ", "\n", "x, "])
def test_bpe_memory_does_not_grow(unit):
    """What is held beside the text is the same for a text four times as long, one pre-token or many."""
    c, peaks = bpe.codec(BYTE_BPE), []
    for n in (300_000, 1_200_000):
        text = unit * (n // len(unit))
        tracemalloc.start()
        back = bpe.Decoder(c.m)
        for block in c.stream(text):
            back.feed(np.frombuffer(block, dtype="<u4").tolist())
        peaks.append(tracemalloc.get_traced_memory()[1])
        tracemalloc.stop()
    assert peaks[1] <= 1.2 * peaks[0] + 200_000


def test_decoding_of_broken_bytes(reference):
    c = bpe.codec(BYTE_BPE)
    ids = [c.m.id_of[bytes([b])] for b in (0xE4, 0xB8, 0x41, 0xFF, 0xF0, 0x9F)]
    assert "".join(c.decode_stream(ids, block=1)) == reference.decode(ids, skip_special_tokens=False)


def test_round_trip_of_odd_rows(odd, reference):
    rows = bpe.round_trip(odd, BYTE_BPE).collect()
    assert len(rows) == 9
    by = {r["doc_id"]: r for r in rows}
    assert by[1]["n_tokens"] == 0 and by[1]["decoded_sha256"] == hashlib.sha256(b"").hexdigest()
    assert by[5]["decoded_sha256"] == hashlib.sha256(("word " * 30_000).encode()).hexdigest()
    assert bpe.round_trip(odd.limit(0), BYTE_BPE).count() == 0


def test_op5_on_a_table(spark, sf_dir, reference):
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    for r in queries.op5_bpe_stream(spark, sf_dir).collect():
        ids = reference.encode(docs[r["doc_id"]], add_special_tokens=False).ids
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(docs[r["doc_id"]].encode()).hexdigest()


def test_encoded_and_decoded_tables(docs_of):
    back = bpe.decoded(bpe.encoded(docs_of([(1, "Hello wörld"), (2, None)]), BYTE_BPE), BYTE_BPE)
    assert {r["doc_id"]: r["text"] for r in back.collect()} == {1: "Hello wörld", 2: ""}


@given(st.sets(st.text("abc", min_size=1, max_size=4), min_size=1), st.sets(st.text("abc", min_size=1, max_size=4), min_size=1), st.text("abc", min_size=1, max_size=12))
@settings(max_examples=500)
def test_longest_match_counts(starts, inner, word):
    a = wordpiece.Automaton(starts, inner)
    assert a.count(word) == a.greedy(word, starts, inner)


WORDS_OF = st.lists(st.sampled_from(["the ", "Don't", "we'll", " ", "\n", "x1", "42", "...", "\u00e9", "e\u0301", "\u03a3", "\u0130", "\x1c", "\u00a0", "\u4e2d", "\U0001f600", "<|endoftext|>", "'s"]), max_size=20).map("".join) | st.text(max_size=30)


@pytest.fixture(scope="module")
def words_of():
    """Words by the library's own normaliser and pre-tokeniser, with the file's added tokens apart."""
    t = Tokenizer.from_file(WORD_BPE)

    def words(text):
        out = []
        for k, part in enumerate(re.split(r"(<\|startoftext\|>|<\|endoftext\|>)", text)):
            out += [None] if k % 2 else [w for w, _ in t.pre_tokenizer.pre_tokenize_str(t.normalizer.normalize_str(part))]
        return out

    return words


@given(text=WORDS_OF)
@settings(max_examples=400, deadline=None)
def test_words_are_those_of_the_library(words_of, text):
    c = wordpiece.counter(WORD_BPE)
    want = words_of(text)
    assert c.count(text) == (sum(1 if w is None else c.automaton.greedy(w + "\0", c.starts, c.inner) for w in want), len(want))


def test_op4_equals_greedy_matching(spark, sf_dir, odd, words_of):
    c = wordpiece.counter(WORD_BPE)
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    for r in queries.op4_token_counts(spark, sf_dir).collect():
        words = words_of(docs[r["doc_id"]])
        assert r["n_words"] == len(words)
        assert r["n_tokens"] == sum(c.automaton.greedy(w + "\0", c.starts, c.inner) for w in words)
    got = {r["doc_id"]: (r["n_tokens"], r["n_words"]) for r in wordpiece.count(odd, WORD_BPE).collect()}
    assert got[1] == got[2] == got[3] == (0, 0) and got[5][1] == 30_000 and len(got) == 8


def test_op8_equals_sql(spark, sf_dir):
    assert_same(queries.op8_quality_rules(spark, sf_dir), rules.oracle(), tables(sf_dir))


def test_rules_on_odd_rows(odd):
    rows = rules.assess(odd).collect()
    assert len(rows) == 9
    by = {r["doc_id"]: r for r in rows}
    assert by[1]["n_words"] == by[2]["n_words"] == by[3]["n_words"] == 0 and by[1]["base_failed"] and not by[1]["kept"]
    assert by[4]["n_symbols"] == 3 and by[5]["n_repeat_words"] == 30_000
    kept = rules.accepted(odd)
    assert kept.columns == odd.columns and kept.count() == 0
    assert rules.assess(odd.limit(0)).count() == 0


def test_repeated_windows_of_a_small_text(docs_of):
    text = " ".join("abcdefgh") + " x " + " ".join("abcdefgh") + " " + " ".join(f"w{k}" for k in range(30))
    row = rules.assess(docs_of([(1, text)])).collect()[0]
    assert row["n_repeat_words"] == 16 and not row["base_failed"] is None


def test_op3_equals_sql(spark, sf_dir):
    assert_same(queries.op3_url_filters(spark, sf_dir), urls.oracle(), tables(sf_dir))


PAGES = [
    (1, "https://a.example.com/en/x", None),
    (2, "https://mirror.org/x", '<link rel="canonical" href="https://a.example.com/en/x">'),
    (3, "https://far.org/y", '<meta http-equiv="refresh" content="0; url=https://mirror.org/x/">'),
    (4, "https://good.org/", '<link href="https://shop.com/" rel=canonical>'),
    (5, "https://both.org/z", '<link rel="canonical" href="https://a.example.com/en/x"><link rel="canonical" href="https://shop.com/">'),
    (6, "HTTP://WWW.EXAMPLE.COM/en/q?x#y", ""),
    (7, None, "<p>"),
    (8, "no scheme", None),
    (9, "http://mirror.org/x#part", None),
    (10, "https://x.net/es/1", '<link rel="canonical" href="/es/1">'),
]


def test_blocks_spread_and_allows_prevail(spark):
    pages = spark.createDataFrame(PAGES, "page_id long, url string, html string")
    got = {r["page_id"]: (r["rule"], r["verdict"]) for r in urls.judge(pages).collect()}
    assert got[1] == ("example.com/en/", "block")
    # 5 ties the blocked and the allowed page into one component, in which the explicit allow prevails
    assert got[2] == got[3] == got[9] == (None, "allow")
    assert got[6] == ("www.example.com/en/", "allow") and got[7] == got[8] == (None, "allow") and got[10] == ("net/es/", "block")
    apart = urls.judge(pages.where("page_id <> 5"))
    got = {r["page_id"]: (r["rule"], r["verdict"]) for r in apart.collect()}
    assert got[2] == got[3] == got[9] == (None, "block") and got[4] == (None, "allow")
    con = duckdb.connect()
    frame = pages.where("page_id <> 5").toPandas()
    con.register("pages", frame)
    assert_same(apart, urls.oracle(), con)
    assert urls.judge(pages.limit(0)).count() == 0


@pytest.mark.parametrize(
    "tag, want",
    [
        ('<link rel="nofollow canonical" href="../z">', "http://h.org/a/z"),
        ("<link href=y.html rel=canonical>", "http://h.org/a/b/y.html"),
        ('<link title="1 > 0" rel="canonical" href="/y?p=1&amp;q=2#top">', "http://h.org/y?p=1&q=2#top"),
        ('<meta content="5;URL=\'//o.net/x\'" http-equiv=Refresh>', "http://o.net/x"),
        ('<meta property="og:url" content="?id=3">', "http://h.org/a/b/c?id=3"),
        ('<link rel="canonical" href="./../../../k/.">', "http://h.org/k/"),
        ('<!-- <link rel="canonical" href="/no"> --><p>', None),
        ('<script>"<link rel=canonical href=/no>"</script>', None),
        ('<link rel="canonical" href="#top"><link rel="canonical" href="mailto:x@y.z"><link rel="canonical">', None),
        ('<link rel="canonical-not" href="/no"><linker rel=canonical href="/no"><meta content="/no">', None),
        ('<link rel="canonical" href="/unclosed', None),
    ],
)
def test_alias_targets(spark, tag, want):
    """Each form alone, in the operator and in its SQL: the page is blocked with the page that it names."""
    url = "http://h.org/a/b/c?d=1"
    found = [full for t in urls.targets(tag) if (full := urls.resolved(url, t))]
    assert found == ([] if want is None else [want])
    other = want or "http://h.org/no"
    rules = (("block", "block.org", "/"),)
    rows = [(1, url, tag), (2, other, '<link rel="canonical" href="https://block.org/q">'), (3, "http://h.org/no", '<link rel="canonical" href="https://block.org/q">')]
    pages = spark.createDataFrame(rows if want else rows[::2], "page_id long, url string, html string")
    got = urls.judge(pages, rules)
    assert {r["page_id"]: r["verdict"] for r in got.collect()}[1] == ("allow" if want is None else "block")
    con = duckdb.connect()
    con.register("pages", pages.toPandas())
    assert_same(got, urls.oracle(rules), con)


def test_url_filters_of_odd_rows(spark):
    """Repeated rows, a very long page, clashing columns, colliding hashes' way by strings."""
    from pyspark.sql import functions as F

    long = "<p>" * 200_000 + "<link " + "a=b " * 50_000 + 'rel="canonical" href="https://a.example.com/en/x">'
    rows = [(1, "https://m.org/1", long), (2, "https://m.org/2", None), (2, "https://m.org/2", None), (None, None, None), (3, "http://x y/<", "<link rel=canonical href='::'>" * 3)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    for c in ("key", "rule", "verdict", "decision", "host", "path", "a", "b", "comp"):
        pages = pages.withColumn(c, F.lit("x"))
    got = sorted((r["page_id"] or 0, r["verdict"]) for r in urls.judge(pages).collect())
    assert got == [(0, "allow"), (1, "block"), (2, "allow"), (2, "allow"), (3, "allow")]
    assert urls.judge(pages).columns == ["page_id", "host", "path", "rule", "verdict"]


def test_planted_aliases_decide(spark, sf_dir):
    """Every form of tag blocks or allows some page, and the SQL agrees."""
    got = queries.url_aliases_planted(spark, sf_dir)
    assert_same(got, urls.planted_oracle(), tables(sf_dir))
    assert {r["verdict"] for r in got.collect()} == {"allow", "block"} and all(r["rule"] is None for r in got.collect())


def test_token_counts_of_nothing(docs_of):
    assert wordpiece.count(docs_of([]).limit(0), WORD_BPE).count() == 0


def test_given_redirects(spark):
    pages = spark.createDataFrame([(1, "https://plain.org/a", None)], "page_id long, url string, html string")
    hops = spark.createDataFrame([("https://plain.org/a", "https://y.net/fr/z")], "source string, target string")
    assert urls.judge(pages, redirects=hops).collect()[0]["verdict"] == "block"
