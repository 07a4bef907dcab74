import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tubeanon.llm import common, jaccard, linededup, packing, tokens, urlfilter
from tubeanon.llm.queries import QUERIES

SCHEMA = "doc_id long, text string, lang string, h1 string, id int"
ODD = [
    (1, None, "en", "x", 1), (2, "", None, None, None), (3, "a" * 5000 + " b", "en", "y", 2), (4, "one two\nthree", "en", "z", 3),
    (4, "one two\nthree", "en", "z", 3), (5, "hi <|endoftext|> there", "de", "", 4), (6, "ა ბ ٣ ꟓࢗ \U00016d40", "fr", "", 5),
]


def reference_ids(text):
    return tokens.library(tokens.vocabulary(tokens.BPE_JSON)).encode(text or "", add_special_tokens=False).ids


def check_packing(rows, texts):
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r), by_seq[r.sequence_id].append(r)
    for doc, text in texts.items():
        ids, at = np.array(reference_ids(text) + [1], "<u4"), 0
        for r in sorted(by_doc[doc], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == ids.size
            assert r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == ids.size
    for pieces in by_seq.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
    return sum(r.length for r in rows) / (2048 * len(by_seq))


def test_packing_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    fill = check_packing(QUERIES["op1_pack_sequences"](spark, sf).collect(), {r.doc_id: r.text for r in docs.collect()})
    assert fill > 0.95


def test_packing_odd_rows_and_empty(spark):
    docs = spark.createDataFrame([r for i, r in enumerate(ODD) if i != 4], SCHEMA)
    check_packing(packing.pack_documents(docs).collect(), {r[0]: r[1] for r in ODD})
    assert packing.pack_documents(docs.limit(0)).collect() == []
    assert len(packing.pack_documents(spark.createDataFrame(ODD, SCHEMA)).where("doc_id = 4").collect()) == 2
    clash = spark.createDataFrame([(None, "a b", 1, 2), (1, "word " * 60_000, 3, 4)], "doc_id long, text string, start int, bin int")
    got = packing.pack_documents(clash).collect()
    assert sum(r.length for r in got if r.doc_id is None) == 3 and sum(r.length for r in got if r.doc_id == 1) == len(reference_ids("word " * 60_000)) + 1


@settings(max_examples=30, deadline=None)
@given(st.lists(st.integers(0, 40), min_size=32, max_size=32))
def test_packing_plan_uses_each_length_once(counts):
    plan = packing.packing_plan(np.array(counts, np.int64))
    used, room = np.zeros(33, int), defaultdict(int)
    for b, rank, n, sequence, _ in plan:
        assert rank == used[b]
        used[b] += n
        for s in range(sequence, sequence + n):
            room[s] += b
    assert used[1:].tolist() == counts
    assert all(v <= 32 for v in room.values())


def test_nnls_beats_zero_and_is_nonnegative():
    combos = packing.combinations(16, 3)
    assert (combos.sum(1) == 16).all()
    h = np.array([5, 9, 0, 4, 4, 8, 1, 3, 3, 7, 2, 2, 6, 1, 0, 2.0])
    x = packing.solve_nnls(combos, h)
    A = np.stack([(combos == b).sum(1) for b in range(1, 17)])
    assert (x >= 0).all() and np.linalg.norm(A @ x - h) < 0.5 * np.linalg.norm(h)


def test_token_counts(spark, sf):
    want = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = QUERIES["op2_token_counts"](spark, sf).collect()
    assert len(got) == len(want)
    for r in got:
        n = len(reference_ids(want[r.doc_id]))
        assert (r.n_bytes, r.n_tokens, r.over_limit) == (len(want[r.doc_id].encode()), n, n > 1024)


def test_token_counts_odd(spark):
    got = tokens.count_tokens(spark.createDataFrame(ODD, SCHEMA)).collect()
    assert sorted((r.doc_id, r.n_tokens) for r in got) == sorted((r[0], len(reference_ids(r[1]))) for r in ODD)
    assert tokens.count_tokens(spark.createDataFrame([], SCHEMA)).collect() == []


def test_token_counts_do_not_depend_on_the_sample(spark, sf, monkeypatch):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    whole = sorted(map(tuple, tokens.count_tokens(docs).collect()))
    monkeypatch.setattr(tokens, "SAMPLE", 3)
    assert tokens.frequent_pretokens(docs, sample=3) != tokens.frequent_pretokens(docs)
    assert sorted(map(tuple, tokens.count_tokens(docs).collect())) == whole


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet="ab'stre mdl01\n\t !<|>éß中あ한٣²  ", max_size=60))
def test_encoders_agree(text):
    ids = tokens.encode(text, tokens.vocabulary(tokens.BPE_JSON), tokens.vocabulary(tokens.BPE_RANKS)).tolist()
    assert ids == reference_ids(text)


def test_agreed_blocks_split_alike():
    """The blocks that count as plain are those in which both pre-tokenisers cut alike."""
    split = tokens.library(tokens.vocabulary(tokens.BPE_JSON)).pre_tokenizer.pre_tokenize_str
    for code in [*range(1, 0x558), *range(0x2000, 0x2065), *range(0x3041, 0x3100), *range(0x4E00, 0x9FA6, 17), *range(0xAC00, 0xD7A4, 17)]:
        c = chr(code)
        text = f"a{c}1{c}!{c} {c}{c}"
        if tokens.plain(text):
            assert [s[1] for s in split(text)] == [m.span() for m in tokens.pattern().finditer(text)]


def brute_lines(rows, min_docs=3):
    holders = defaultdict(set)
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate({i: i + 32 for i in range(65, 91)})
    for d, t in rows:
        for line in (t or "").split("\n"):
            holders[key(line)].add(d)
    out = {}
    for d, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if len(key(x)) < 20 or len(holders[key(x)]) < min_docs or d == max(holders[key(x)])]
        out[d] = (len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())
    return out


@pytest.mark.parametrize("parts", [1, 7])
def test_line_dedup_hot_lines(spark, parts):
    rng = np.random.default_rng(parts)
    pool = ["common line that everyone has", "  Common Line that everyone has\t", "éééééééééééééééééééé", "short", "another line of some length", "x" * 19, "y" * 20]
    rows = [(i, None if i % 50 == 7 else "\n".join(rng.choice(pool, rng.integers(0, 6)).tolist() + [f"own line number {i} of this text"])) for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(parts)
    spark.conf.set("spark.sql.shuffle.partitions", str(parts * 3))
    try:
        got = {r.doc_id: (r.n_lines, r.n_dropped, r.kept_sha256) for r in linededup.dedup_report(df).collect()}
        texts = {r.doc_id: r.text for r in linededup.dedup_text(df).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert got == brute_lines(rows)
    assert all(hashlib.sha256((texts[d] or "").encode()).hexdigest() == got[d][2] for d in got)
    assert texts[7] is None


def test_line_dedup_empty_and_odd(spark):
    assert linededup.dedup_report(spark.createDataFrame([], SCHEMA)).collect() == []
    assert len(linededup.dedup_report(spark.createDataFrame(ODD, SCHEMA)).collect()) == len(ODD)
    assert linededup.dedup_text(spark.createDataFrame(ODD, SCHEMA)).columns == ["doc_id", "text", "lang", "h1", "id"]


def test_url_rules_against_running_all():
    urls = [
        None, "", "no scheme", "http://a.NET/x", "https://m.example.net/en/1?x#y", "http://example.net/EN/", "http://x.org/fr/", "http://x.org",
        "http://org/fr/a", "http://example.com/de/casino", "http://c.com/casinos", "http://c.com/casino", "ftp://spam-farm.com/ads/",
        "http://adult-new-video.tv/", "http://notexample.com/de/", "://net/",
    ]
    rules = [urlfilter.parse_rule(*r) for r in urlfilter.HOST_RULES + urlfilter.PATTERN_RULES]
    index, always = urlfilter.build_index(rules, {"net": 100, "example": 3})
    for url in urls:
        fetched = urlfilter.judge(url, rules, {}, index, always)
        everything = urlfilter.judge(url, rules, {}, {}, list(range(len(rules))))
        assert fetched[:3] == everything[:3]
    named = lambda url: [r and r.name for r in urlfilter.judge(url, rules, {}, index, always)[:3]]
    assert urlfilter.split_url(urls[4]) == ("m.example.net", "/en/1") and named(urls[4])[0] == "example.net/en/"
    assert named(urls[10]) == [None, None, None]
    assert named(urls[11]) == [None, None, "casino"]


def test_url_rules_in_parts(spark, monkeypatch):
    """A list longer than what is sent at once gives the same rows."""
    urls = [
        None, "x", "http://m.example.net/en/1", "http://a.net/casino", "http://x.org/fr/ads", "http://example.com/de/", "http://c.com/casino",
        "http://c.com/ads/good", "http://" + "a/" * 30_000 + "casino",
    ]
    rules = urlfilter.HOST_RULES + urlfilter.PATTERN_RULES + [("allow", "good"), ("block", "||com^/")]
    df = spark.createDataFrame(
        [(i, u, "r", "v", 0) for i, u in enumerate([*urls, *urls])], "page_id long, url string, rule string, verdict string, tried int",
    ).repartition(3)
    whole = sorted(map(tuple, urlfilter.filter_urls(df, rules).collect()), key=str)
    monkeypatch.setattr(urlfilter, "PART_RULES", 2)
    assert sorted(map(tuple, urlfilter.filter_urls(df, rules).collect()), key=str) == whole
    assert {r.verdict for r in urlfilter.filter_urls(df, []).collect()} == {"allow"}


def test_url_filter_frame(spark):
    df = spark.createDataFrame([(1, None, "h"), (2, "http://a.net/", "h"), (2, "http://a.net/", "h")], "page_id long, url string, host string")
    got = urlfilter.filter_urls(df).collect()
    assert [r.verdict for r in sorted(got, key=lambda r: r.page_id)] == ["allow", "block", "block"]
    assert urlfilter.filter_urls(df.limit(0)).collect() == []


@settings(max_examples=100, deadline=None)
@given(st.lists(st.text(alphabet="ab C\n\té", max_size=40), max_size=8))
def test_words_and_shingles_against_plain_python(texts):
    import pyarrow as pa

    pat = re.compile(r"[^\x20\x09-\x0D]+")
    meaning = {}  # one hash, one shingle, over all texts and chunks
    for lo, hi, buf, at in common.chunks(pa.array(texts, pa.string()), 16):
        value, of = common.shingles(common.Words(buf, at, lower=True), 3)
        for d in range(hi - lo):
            w = pat.findall(texts[lo + d].translate({i: i + 32 for i in range(65, 91)}))
            want = [tuple(w[i : i + 3]) for i in range(max(len(w) - 2, min(len(w), 1)))]
            got = value[of == d].tolist()
            assert len(got) == len(want)
            assert all(meaning.setdefault(h, s) == s for h, s in zip(got, want))
    assert len(set(meaning.values())) == len(meaning)


def test_run_hashes_equal_runs_equal_hashes():
    rng = np.random.default_rng(1)
    base = rng.integers(0, 1 << 62, 80, dtype=np.uint64)
    h = np.concatenate([base, base[:7], base])
    for k in (1, 2, 3, 5, 13, 50):
        r = common.run_hashes(h, k)
        assert r.size == h.size - k + 1
        assert (r[: 80 - k + 1] == r[87 : 87 + 80 - k + 1]).all()
        assert np.unique(r[: 80 - k + 1]).size == 80 - k + 1


@settings(max_examples=150, deadline=None)
@given(st.integers(0, 10_000), st.integers(1, 300), st.integers(0, 60), st.integers(0, 60))
def test_signatures_never_rule_out_a_similar_pair(seed, common_n, own_a, own_b):
    rng = np.random.default_rng(seed)
    value = np.unique(rng.integers(0, 1 << 62, common_n + own_a + own_b, dtype=np.uint64))
    a, b = np.sort(value[: common_n + own_a]), np.sort(np.concatenate([value[:common_n], value[common_n + own_a :]]))
    if jaccard.similar(a, b, 80):
        assert jaccard.may_be_similar(jaccard.signature(a), a.size, jaccard.signature(b), b.size, 80)
