import hashlib
import itertools
import re
from collections import defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tubeanon.llm import components, decontaminate, jaccard, languageid, quality, substringdedup, topk
from tubeanon.llm.queries import QUERIES

SCHEMA = "doc_id long, text string, lang string, h1 string, cid int"
ODD = [
    (1, None, "en", "x", 1), (2, "", None, None, None), (3, "a" * 5000 + " b", "en", "y", 2), (4, "one two\nthree", "en", "z", 3),
    (4, "one two\nthree", "en", "z", 3), (5, "  \t\n ", "de", "", 4), (None, "no id here", "fr", "", 5),
]
PAT = re.compile(r"[^\x20\x09-\x0D]+")
WORDS = ["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta", "theta", "iota", "kappa", "lam", "mu", "nu", "xi", "omi", "pi", "rho", "sig", "tau", "ups"]


def fresh(rng, n):
    return [f"w{rng.integers(1 << 40)}" for _ in range(n)]


# n-gram Jaccard join


def shingle_set(text):
    w = PAT.findall((text or "").translate({i: i + 32 for i in range(65, 91)}))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute_components(rows, percent=80):
    sets = {d: shingle_set(t) for d, t in rows}
    parent = {d: d for d in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        i = len(sets[a] & sets[b])
        if i and 100 * i >= percent * len(sets[a] | sets[b]):
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    return {d: (len(sets[d]), root(d)) for d in sets}


def near_copy_rows(seed):
    """Chains of near copies at and about the threshold, short texts, shared passages, copies of copies."""
    rng = np.random.default_rng(seed)
    rows, passage = [], fresh(rng, 30)
    for _ in range(12):
        base = fresh(rng, int(rng.integers(3, 60)))
        if rng.random() < 0.5:
            at = int(rng.integers(0, len(base)))
            base = base[:at] + passage + base[at:]
        rows.append(base)
        for _ in range(int(rng.integers(0, 8))):
            near = list(rows[int(rng.integers(max(0, len(rows) - 4), len(rows)))])
            for _ in range(int(rng.integers(0, 3))):
                at = int(rng.integers(0, len(near)))
                near[at : at + 1] = fresh(rng, int(rng.integers(0, 3)))
            rows.append(near)
    rows += [[], ["Alone"], ["alone"], ["a", "b"], WORDS[:5], WORDS[:6], WORDS[:9], WORDS[:10], WORDS[:10]]
    order = rng.permutation(len(rows))
    return [(int(i), " ".join(rows[j])) for i, j in enumerate(order)]


@pytest.mark.parametrize("seed,bound", [(1, None), (2, 0), (3, 12), (4, 9)])
def test_jaccard_components_against_all_pairs(spark, seed, bound):
    rows = near_copy_rows(seed)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.jaccard_components(df, bound=bound).collect()}
    assert got == brute_components(rows)


def test_jaccard_opens_lists_across_components(spark):
    """A list whose least set is not similar to the others must still find links among the others."""
    rng = np.random.default_rng(0)
    shared, rows = fresh(rng, 12), []
    for _ in range(4):
        tail = fresh(rng, 40)
        for _ in range(3):
            rows.append(shared + tail[: 40 - int(rng.integers(0, 4))])
    rows = [(i, " ".join(r)) for i, r in enumerate(rows)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.jaccard_components(df, bound=0).collect()}
    assert got == brute_components(rows)


def test_jaccard_light_sets_across_groups(spark, monkeypatch):
    """Sets that don't fit with the least set of a subset in their own group may fit with a smaller one of another group."""
    monkeypatch.setattr(jaccard, "GROUP", 12)
    rng = np.random.default_rng(1)
    rows = []
    for _ in range(25):
        s = fresh(rng, 8)
        rows += [s + fresh(rng, 1), s + fresh(rng, 1), fresh(rng, 9)]  # the copies in one group, their common part in another
        rows += [s[: 8 - int(rng.integers(0, 2))] + fresh(rng, int(rng.integers(0, 4))) for _ in range(3)] + [s]
    df = spark.createDataFrame([(i, " ".join(r)) for i, r in enumerate(rows)], "doc_id long, text string").repartition(16)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.jaccard_components(df, bound=12).collect()}
    assert got == brute_components([(i, " ".join(r)) for i, r in enumerate(rows)])


@pytest.mark.parametrize("short,block,group", [(1, 400_000, 1_500_000), (1, 60, 150), (3, 40, 200)])
def test_jaccard_scans_bundles(spark, monkeypatch, short, block, group):
    """Every list scanned, in blocks far smaller than the bundles: the same components as all pairs."""
    for name, value in (("SHORT", short), ("BLOCK", block), ("GROUP", group)):
        monkeypatch.setattr(jaccard, name, value)
    rng = np.random.default_rng(5)
    base, rows = fresh(rng, 70), []
    for _ in range(60):  # most are near misses of each other
        near = list(base)
        for at in rng.integers(0, len(near), int(rng.integers(1, 4))):
            near[at] = fresh(rng, 1)[0]
        rows.append(near[: 70 - int(rng.integers(0, 6))])
    rows = [(i, " ".join(r)) for i, r in enumerate(rows)] + [(100 + i, t) for i, t in near_copy_rows(6)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.jaccard_components(df, bound=0).collect()}
    assert got == brute_components(rows)


def test_jaccard_deals_large_bundles(spark, monkeypatch):
    """Each probe meets each set of like size once, whatever the number of blocks."""
    monkeypatch.setattr(jaccard, "BLOCK", 50)
    rows = [(7, i, 20 + i % 9, 7 if i % 3 else i) for i in range(60)] + [(8, i, 5, i) for i in range(100, 103)]
    out = jaccard.dealt(spark.createDataFrame(rows, "bundle long, x long, n int, component long"), 80, 50).collect()
    held = {r.x: (r.bundle, r.band, r.part) for r in out if r.base}
    assert len(held) == sum(r.base for r in out) == 63 and {held[x][1:] for x in (100, 101, 102)} == {(-1, 0)}
    at = {(r.x, (r.bundle, r.band, r.part)) for r in out}
    assert len(at) == len(out)
    for b, x, n, c in rows:
        for b2, y, m, _ in rows:
            if b == b2 and c != b and 100 * min(n, m) >= 80 * max(n, m):
                assert (x, held[y]) in at


def test_jaccard_odd_rows(spark):
    got = jaccard.jaccard_components(spark.createDataFrame(ODD, SCHEMA)).collect()
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in got) == [(1, 0, 1), (2, 0, 2), (3, 1, 3), (4, 1, 4), (4, 1, 4), (5, 0, 5)]
    assert jaccard.jaccard_components(spark.createDataFrame([], SCHEMA)).collect() == []
    assert jaccard.keep_one(spark.createDataFrame(ODD, SCHEMA)).count() == len(ODD)


def test_light_boundary_follows_cost():
    assert jaccard.light_bound({}, 80) == 0
    assert jaccard.light_bound({5: 1000}, 80) >= 5
    assert jaccard.light_bound({16: 1000}, 80) < 16


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 40), st.integers(1, 40))
def test_needed_overlap(a, b):
    c = jaccard.needed(a, b, 80)
    assert 100 * c >= 80 * (a + b - c) and 100 * (c - 1) < 80 * (a + b - c + 1)


def test_components_of_long_paths(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, 90), (90, 95), (95, 100), (7, 7)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, **{90: 90, 95: 90, 100: 90}}


# Substring dedup


def brute_substrings(rows, n=50):
    words = {d: PAT.findall(t or "") for d, t in rows}
    holder = {}
    for d, w in words.items():
        for i in range(len(w) - n + 1):
            key = tuple(w[i : i + n])
            holder[key] = min(d, holder.get(key, d))
    out = {}
    for d, w in words.items():
        gone = set()
        for i in range(len(w) - n + 1):
            if holder[tuple(w[i : i + n])] < d:
                gone.update(range(i, i + n))
        kept = [x for i, x in enumerate(w) if i not in gone]
        out[d] = (len(w), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest())
    return out


@pytest.mark.parametrize("parts", [1, 5])
def test_substring_dedup_planted(spark, parts):
    rng = np.random.default_rng(parts)
    passages, rows = [fresh(rng, n) for n in (49, 50, 51, 90, 130)], []
    for i in range(60):
        body = fresh(rng, int(rng.integers(0, 80)))
        for p in rng.permutation(5)[: int(rng.integers(0, 4))]:
            cut = int(rng.integers(0, 30)) if rng.random() < 0.5 else 0
            at = int(rng.integers(0, len(body) + 1))
            body[at:at] = passages[p][cut:]
        rows.append((i, "\n".join(body)))
    rows += [
        (60, rows[3][1]), (61, rows[3][1]), (62, None), (63, ""), (64, " ".join(["same"] * 200)), (65, " ".join(["same"] * 120)),
        (66, " ".join(passages[3] + passages[3])),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(parts)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substringdedup.dedup_report(df).collect()}
    assert got == brute_substrings(rows)
    stretches = defaultdict(int)
    for r in substringdedup.maximal_repeats(df).collect():
        assert r.n_words >= 50
        stretches[r.doc] += r.n_words
    assert dict(stretches) == {d: n for d, (_, n, _) in got.items() if n}


@pytest.mark.parametrize("holders,hot,group", [(1, 10_000, 500_000), (16, 1, 500_000), (2, 10_000, 40), (1, 1, 40)])
def test_substring_dedup_beyond_its_bounds(spark, monkeypatch, holders, hot, group):
    """More contexts than holders, salted anchors and small groups give what brute force gives."""
    for name, value in (("HOLDERS", holders), ("HOT", hot), ("GROUP", group)):
        monkeypatch.setattr(substringdedup, name, value)
    rng = np.random.default_rng(holders + hot)
    passage, rows = fresh(rng, 70), []
    ends = [(fresh(rng, 30), fresh(rng, 30)) for _ in range(4)]
    for i in range(40):  # one passage between different neighbours, some of which come again
        a, b = ends[int(rng.integers(0, 4))][0], ends[int(rng.integers(0, 4))][1]
        rows.append((i, " ".join(a[int(rng.integers(0, 25)) :] + passage[int(rng.integers(0, 8)) : 70 - int(rng.integers(0, 8))] + b[: int(rng.integers(0, 30))])))
    rows += [(50 + i, " ".join((["x", "y", "z"] * 60)[i : i + 150])) for i in range(4)] + [(60, " ".join(["x"] * 300)), (61, " ".join(["x"] * 60 + ["y"] + ["x"] * 70))]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substringdedup.dedup_report(df).collect()}
    assert got == brute_substrings(rows)


def test_extension_against_word_by_word():
    """What two occurrences of an anchor share, by extension and by comparing each window."""
    rng = np.random.default_rng(2)
    for _ in range(300):
        seed = [b"s%d" % i for i in range(20)]
        made = []
        for _ in range(2):
            left = int(rng.integers(0, 31))
            extent = int(rng.integers(0, 31 - (30 - left))) if left else 0
            words = [b"%d" % rng.integers(0, 2) if rng.random() < 0.05 else b"0" for _ in range(50 + extent)]
            words[left : left + 20] = seed
            made.append(substringdedup.Occurrence(len(made), [0], extent, left, b" ".join(words)))
        a, b = made
        windows = {(a.left - i, tuple(a.words[i : i + 50])) for i in range(a.extent + 1)}
        want = [i for i in range(b.extent + 1) if (b.left - i, tuple(b.words[i : i + 50])) in windows]
        found = b.covered(a, 50)
        assert want == (list(range(found[0], found[1] + 1)) if found else [])


def test_substring_dedup_odd_rows(spark):
    assert len(substringdedup.dedup_report(spark.createDataFrame(ODD, SCHEMA)).collect()) == len(ODD)
    assert substringdedup.dedup_report(spark.createDataFrame([], SCHEMA)).collect() == []


# Exact top-k


def brute_top(rows, k=10):
    good = [
        (i, [int(np.floor(np.float64(1024) * x)) if abs(x) < 1e300 else int(x) * 1024 for x in v]) for i,
        v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)
    ]
    out = []
    for at, (q, x) in enumerate(good):
        if q % 100 == 0:
            best = sorted((-sum(a * b for a, b in zip(x, y)), i) for j, (i, y) in enumerate(good) if j != at)[:k]
            out += [(q, r, i, min(max(-s, -(1 << 63)), (1 << 63) - 1)) for r, (s, i) in enumerate(best, 1)]
    return sorted(out)


def top_of(df, **more):
    return sorted((r.query_id, r.rank, r.vec_id, r.score) for r in topk.top_k(df, F.col("vec_id") % 100 == 0, **more).collect())


def test_top_k_ties_bad_vectors_and_blocks(spark):
    rng = np.random.default_rng(3)
    rows = [(i, (rng.integers(-8, 8, 6) / 7).tolist() if i % 3 else [0.5, -0.25, 0.1, 0.0, 0.3, 0.9]) for i in range(700)]
    rows += [(1000, None), (1001, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (1100, [float("nan")] * 6), (1200, [float("inf")] * 6), (1300, [0.3, 0.2]), (None, [1.0] * 6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(5)
    for block, qb in ((64, 2), (10_000, 256)):
        assert top_of(df, block=block, query_block=qb) == brute_top(rows)


def test_top_k_huge_values_and_few_rows(spark):
    rows = [(0, [1e6, 2.0]), (1, [1e6, -1e6]), (2, [-3.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    assert top_of(df) == brute_top(rows)
    assert top_of(df.limit(0)) == []


def test_top_k_keeps_every_finite_vector_and_ranks_beyond_longs(spark):
    values = [8e15, 1e16, -1e16, 1e17, 3e17, -3e17, 1e300, 1.7e308, -1.7e308, 0.5, 5e-324]
    rows = [(100 * (i % 3 == 0) + i * (i % 3 != 0) + 200 * i, [v, 1.0, -v / 2]) for i, v in enumerate(values)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(4)
    for block in (2, 10_000):
        assert top_of(df, block=block) == brute_top(rows)


def test_top_k_repeated_ids_are_separate_rows(spark):
    rng = np.random.default_rng(8)
    rows = [(100, [1.0, 2.0]), (100, [1.0, 2.0]), (100, [-1.0, 0.5]), (7, [1.0, 2.0]), (7, [1.0, 2.0])] + [(i, rng.normal(size=2).tolist()) for i in range(10, 30)]
    df = spark.createDataFrame([(i, v, 1, 2, "x") for i, v in rows], "vec_id long, embedding array<double>, rank int, score long, id string").repartition(3)
    got = top_of(df, block=6, query_block=1)
    assert got == brute_top(rows) and len(got) == 30


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 200), st.integers(1, 8), st.integers(0, 10_000))
def test_sliced_block_candidates_hold_the_best(n, k, seed):
    rng = np.random.default_rng(seed)
    values, query = rng.integers(-300, 300, (n, 5)), rng.integers(-300, 300, 5)
    block = topk.SlicedBlock(values, coarse=int(rng.integers(0, 5)))
    score = values @ query
    kth = np.sort(score)[-min(k, n)]
    found = set(topk.positions(block.candidates(query, k)).tolist())
    assert {int(i) for i in np.flatnonzero(score >= kth)} <= found


# Language identification


def test_language_id_held_out(spark, sf):
    got = QUERIES["op4_language_id"](spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id").collect()
    assert len(got) == 200
    held = [r for r in got if r.held_out]
    assert held and np.mean([r.lang == r.lang_pred for r in held]) > 0.95
    assert all(0 <= r.score <= 1 for r in got)


def test_language_id_odd_rows(spark):
    rows = [
        (i, t, lang) for i,
        (t, lang) in enumerate([("the cat and the dog", "en"), ("der hund und die katze", "de"), ("the dog sat", "en"), ("die katze schlief", "de"), (None, "en"), ("text", None)])
    ]
    model = languageid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert model.langs == ["de", "en"]
    asked = spark.createDataFrame([(1, None), (2, "123 !!"), (3, "THE DOG"), (4, "die hund"), (5, "中文"), (5, "中文")], "doc_id long, text string")
    got = {r.doc_id: r for r in languageid.identify(asked, model).collect()}
    assert (got[1].lang_pred, got[1].score, got[2].lang_pred, got[3].lang_pred, got[4].lang_pred) == ("und", 0.0, "und", "en", "de")
    assert got[5].lang_pred in ("de", "en")
    empty = languageid.train(spark.createDataFrame([], "doc_id long, text string, lang string"))
    assert {r.lang_pred for r in languageid.identify(asked, empty).collect()} == {"und"}


def test_language_model_keeps_rare_grams(spark):
    """A language of more than 2^19 distinct 4-grams is trained on all of them, not on the most frequent ones."""
    rng = np.random.default_rng(0)
    letters = np.array([chr(c) for c in range(0x4E00, 0x4E00 + 3000)])
    texts = ["".join(rng.choice(letters, 40_000)) for _ in range(15)]
    model = languageid.train(spark.createDataFrame([(i, t, "zh") for i, t in enumerate(texts)], "doc_id long, text string, lang string"))
    u, n = np.unique(languageid.grams(texts)[0], return_counts=True)
    want = languageid.kneser_ney(u, n)
    assert u.size > 1 << 19
    assert all(np.array_equal(a, b) for a, b in zip(model.models[0][-1], want[-1]))


def test_language_calibration_ignores_the_order_of_rows(spark, sf):
    """Each language has its share of the sample wherever its rows stand, and the query returns rejections."""
    rng = np.random.default_rng(3)
    rows = [(i, " ".join(rng.choice(WORDS[:10] if i < 5000 else WORDS[10:], 6)), "aa" if i < 5000 else "bb") for i in range(5200)]
    ordered = spark.createDataFrame(rows, "doc_id long, text string, lang string").coalesce(1)
    a, b = languageid.train(ordered), languageid.train(ordered.repartition(7))
    assert np.isfinite(a.reject_above).all()
    assert (a.sharpness, a.reject_above) == (b.sharpness, b.reject_above)
    assert {"cross_entropy", "rejected"} <= set(QUERIES["op4_language_id"](spark, sf).columns)


def test_kneser_ney_is_a_distribution():
    """Probabilities after a seen context sum to one over the alphabet."""
    g, _, _ = languageid.grams(["abcabcabd abc ab abdab"] * 3)
    u, n = np.unique(g, return_counts=True)
    model = languageid.kneser_ney(u, n)
    context = int(g[5]) >> languageid.BITS
    every = (np.int64(context) << languageid.BITS) | np.arange(1 << languageid.BITS)
    assert abs((2 ** languageid.log_probabilities(model, every)).sum() - 1) < 1e-6


def plain_kneser_ney(texts, order=4):
    """Interpolated Kneser-Ney with loops and dictionaries: a function (context, symbol) -> probability."""
    counts = {n: defaultdict(int) for n in range(1, order + 1)}
    for t in texts:
        s = [0] * (order - 1) + t
        for i in range(order - 1, len(s)):
            counts[order][tuple(s[i - order + 1 : i + 1])] += 1
    for n in range(order - 1, 0, -1):
        for gram in counts[n + 1]:
            counts[n][gram[1:]] += 1
    discount, totals, kinds = {}, {}, {}
    for n, c in counts.items():
        n1, n2 = sum(v == 1 for v in c.values()), sum(v == 2 for v in c.values())
        discount[n] = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
        totals[n], kinds[n] = defaultdict(int), defaultdict(int)
        for gram, v in c.items():
            totals[n][gram[:-1]] += v
            kinds[n][gram[:-1]] += 1

    def p(gram):
        n = len(gram)
        if not n:
            return 1 / (1 << languageid.BITS)
        below = p(gram[1:])
        total = totals[n].get(gram[:-1], 0)
        if not total:
            return below
        return max(counts[n].get(gram, 0) - discount[n], 0) / total + discount[n] * kinds[n][gram[:-1]] / total * below

    return p


def test_kneser_ney_against_plain_python():
    learn, asked = ["the cat sat on the mat", "a cat and a hat", "mats, cats!"], ["the hat sat", "zzz cat", "mat on a cat the"]
    symbol = languageid.alphabet()[0]

    def symbols(t):
        out = []
        for c in t.lower():
            x = int(symbol[ord(c)])
            if x or (out and out[-1]):
                out.append(x)
        return out + ([0] if out and out[-1] else [])

    p = plain_kneser_ney([symbols(t) for t in learn])
    u, n = np.unique(languageid.grams(learn)[0], return_counts=True)
    ce, _ = languageid.cross_entropies([languageid.kneser_ney(u, n)], asked)
    for t, got in zip(asked, ce[:, 0]):
        s = [0] * 3 + symbols(t)
        want = -np.mean([np.log2(p(tuple(s[i - 3 : i + 1]))) for i in range(3, len(s))])
        assert abs(got - want) < 1e-9


def test_language_id_empty_long_and_clashing(spark):
    model = languageid.train(spark.createDataFrame([(1, "the cat and the dog", "en"), (2, "der hund und die katze", "de")], "doc_id long, text string, lang string"))
    schema = "doc_id long, text string, lang_pred string, score int, rejected string"
    assert languageid.identify(spark.createDataFrame([], schema), model).collect() == []
    rows = [(1, "the dog " * 200_000, "x", 1, "y"), (None, "der hund", "x", 1, "y"), (2, "", "x", 1, "y")]
    got = {r.doc_id: r for r in languageid.identify(spark.createDataFrame(rows, schema), model, keep=["doc_id", "lang_pred", "score", "rejected"]).collect()}
    assert (got[1].lang_pred, got[None].lang_pred, got[2].lang_pred, got[2].rejected) == ("en", "de", "und", True)


def test_language_id_of_many_languages(spark):
    """No bound on the number of languages."""
    letters = "abcdefghij"
    rows = [(i, " ".join([letters[i // 10] + letters[i % 10] + "x"] * 4), f"l{i:03d}") for i in range(90)]
    model = languageid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert len(model.langs) == 90
    got = languageid.identify(spark.createDataFrame([(i, t, x) for i, t, x in rows], "doc_id long, text string, lang string"), model, keep=["doc_id", "lang"]).collect()
    assert all(r.lang == r.lang_pred for r in got)


# Quality classifier


def loop_em(patterns, gold, n, rounds):
    """Expectation-maximisation, a row and a labeller at a time."""
    m = len(quality.LABELLERS)
    bits = [[p >> j & 1 for j in range(m)] for p in patterns]
    z = []
    for b, g in zip(bits, gold):
        w = [0.05 if any(b) else 0.95] + [0.01] * m
        w[0] += 0.0
        if any(b):
            w[1 + b.index(1)] += 0.9
        w = [x if (g != 0 or c == 0) and (g != 1 or c > 0) else 0.0 for c, x in enumerate(w)]
        z.append([x / sum(w) for x in w])
    for _ in range(rounds):
        mass = [sum(k * r[c] for k, r in zip(n, z)) for c in range(m + 1)]
        fires = [[(sum(k * r[c] for k, r, b in zip(n, z, bits) if b[j]) + 5 * (0.005 if c == 0 else 0.9 if c == j + 1 else 0.1)) / (mass[c] + 5) for c in range(m + 1)] for j in range(m)]
        shares = [(mass[c] + 1) / (sum(n) + m + 1) for c in range(m + 1)]
        new = []
        for b, g in zip(bits, gold):
            w = []
            for c in range(m + 1):
                x = shares[c]
                for j in range(m):
                    x *= fires[j][c] if b[j] else 1 - fires[j][c]
                w.append(x if (g != 0 or c == 0) and (g != 1 or c > 0) else 0.0)
            new.append([x / sum(w) for x in w])
        z = new
    return np.array(fires), np.array(shares), np.array([1 - r[0] for r in z])


def test_em_against_loops():
    rng = np.random.default_rng(4)
    patterns = np.unique(rng.integers(0, 256, 25))
    n = rng.integers(1, 500, patterns.size).astype(float)
    gold = rng.choice([-1, -1, 0, 1], patterns.size)
    got = quality.fit_labellers(patterns, gold, n, rounds=30)
    for a, b in zip(got, loop_em(patterns.tolist(), gold.tolist(), n.tolist(), 30)):
        assert np.abs(a - b).max() < 1e-7
    assert (got[2][gold == 0] < 1e-9).all() and (got[2][gold == 1] > 1 - 1e-9).all()


def test_scorer_learns_from_posteriors_without_any_label(spark):
    """Documents without labels train the scorer: words that go with votes get weights, and catch bad texts that no labeller fires on."""
    rng = np.random.default_rng(6)
    rows = []
    for i in range(600):
        if i % 4 == 0:
            rows.append((i, " ".join(["JUNKWORD", "SPAMTERM", *rng.choice(["BUY", "NOW", "CHEAP"], 6).tolist(), f"N{i}"])))
        else:
            rows.append((i, " ".join(rng.choice(WORDS, 12).tolist() + [f"n{i}"])))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = quality.fit(docs, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert np.count_nonzero(model.weights)
    asked = spark.createDataFrame([(1, "junkword spamterm buy now cheap buy now"), (2, " ".join(WORDS[:10]))], "doc_id long, text string")
    got = {r.doc_id: r for r in quality.score_documents(asked, model, ["doc_id"]).collect()}
    assert got[1].votes == 0 and got[1].bad_score > 10 * got[2].bad_score


def test_quality_stage_on_odd_rows(spark):
    schema = "doc_id long, text string, rejected string, votes int, bad_score string"
    rows = [
        (1, None, "a", 1, "b"), (2, "", "a", 1, "b"), (None, "a plain text of several words", "a", 1, "b"),
        (3, "a plain text of several words", None, None, None), (3, "a plain text of several words", None, None, None),
        (3, "another text under the same number", "q", 2, "r"), (4, "good words and more " * 60_000, "a", 1, "b"),
    ]
    docs = spark.createDataFrame(rows, schema)
    labels = spark.createDataFrame([(3, 1, 0), (4, 1, 0)], "doc_id long, quality int, toxic int")
    model = quality.fit(docs, labels)
    kept = [tuple(r) for r in quality.keep_good(docs, model).collect()]
    assert sorted(kept, key=str) == sorted((r for r in rows if r[1]), key=str)
    assert quality.keep_good(docs.limit(0), model).collect() == [] and quality.keep_good(docs, model).schema == docs.schema
    assert len(quality.score_documents(docs, model, ["doc_id", "votes", "rejected"]).collect()) == len(rows)


def test_quality_keeps_good_and_rejects_bad(spark, sf):
    sf = sf.replace("0.001", "0.01")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    got = QUERIES["op3_quality_classifier"](spark, sf).join(labels, "doc_id").collect()
    bad = [r.rejected for r in got if r.quality == 0]
    good = [r.rejected for r in got if r.quality == 1 and r.toxic == 0]
    assert np.mean(bad) > 0.95 and np.mean(good) < 0.03


def test_quality_generalises_to_held_out_labels(spark, sf):
    sf = sf.replace("0.001", "0.1")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.fit(docs, labels.where("doc_id % 2 = 0"))
    got = quality.score_documents(docs, model, ["doc_id"]).join(labels.where("doc_id % 2 = 1"), "doc_id").groupBy("quality", "toxic").agg(F.avg(F.col("rejected").cast("int")).alias("r")).collect()
    rate = {(r.quality, r.toxic): r.r for r in got}
    assert rate[(0, 0)] > 0.95 and rate[(1, 1)] > 0.7 and rate[(1, 0)] < 0.02


def test_quality_odd_rows(spark):
    labels = spark.createDataFrame([(3, 1, 0), (3, 0, 0), (None, 1, 1), (77, 1, 0)], "doc_id long, quality int, toxic int")
    docs = spark.createDataFrame(ODD, SCHEMA)
    for known in (labels, labels.limit(0)):
        model = quality.fit(docs, known)
        got = quality.score_documents(docs, model, ["doc_id", "h1"]).collect()
        assert len(got) == len(ODD)
        assert all(r.rejected and r.bad_score == 1 for r in got if r.doc_id in (1, 2))
    assert quality.score_documents(docs.limit(0), quality.fit(docs.limit(0), labels.limit(0)), ["doc_id"]).collect() == []


def test_em_finds_a_planted_labeller():
    rng = np.random.default_rng(5)
    bad = rng.random(20_000) < 0.2
    votes = np.zeros((bad.size, len(quality.LABELLERS)), bool)
    votes[:, 0] = np.where(bad, rng.random(bad.size) < 0.7, rng.random(bad.size) < 0.01)
    votes[:, 3] = np.where(bad, rng.random(bad.size) < 0.6, rng.random(bad.size) < 0.02)
    pattern, n = np.unique(votes @ (1 << np.arange(votes.shape[1])), return_counts=True)
    _, shares, p = quality.fit_labellers(pattern, np.full(pattern.size, -1), n.astype(float))
    both = pattern == (1 | 8)
    assert p[both] > 0.95 and p[pattern == 0] < 0.2


# Decontamination


def brute_smith_waterman(a, b):
    best, before = 0, [0] * (len(b) + 1)
    for x in a:
        here = [0]
        for j, y in enumerate(b, 1):
            here.append(max(0, before[j - 1] + (decontaminate.MATCH if x == y else decontaminate.MISMATCH), before[j] + decontaminate.GAP, here[j - 1] + decontaminate.GAP))
        best, before = max(best, *here), here
    return best


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.lists(st.integers(0, 4), min_size=1, max_size=9), st.lists(st.integers(0, 4), max_size=14)), min_size=1, max_size=5))
def test_alignment_against_plain_dynamic_programming(pairs):
    got, _ = decontaminate.align([np.array(a, np.uint64) for a, _ in pairs], [np.array(b, np.uint64) for _, b in pairs])
    assert got.tolist() == [brute_smith_waterman(a, b) for a, b in pairs]


def test_decontamination_finds_exact_and_edited_copies(spark):
    rng = np.random.default_rng(9)
    items = [(i, " ".join(fresh(rng, int(rng.integers(12, 50))))) for i in range(20)]
    docs, want = [], set()
    for d in range(80):
        body = fresh(rng, 120)
        if d % 4 == 0:
            item, text = items[d % 20]
            words = text.split()
            if d % 8 == 0:  # every seventh word replaced, one dropped, punctuation and case changed
                words = [w if i % 7 else "other" for i, w in enumerate(words)]
                words = [w.upper() + "," for w in words[:5] + words[6:]]
            at = int(rng.integers(0, 120))
            body[at:at] = words
            want.add((d, item))
        docs.append((d, " ".join(body)))
    docs += [(90, None), (91, ""), (92, " ".join(items[0][1].split()[:6]))]
    docs_df = spark.createDataFrame(docs, "doc_id long, text string").repartition(4)
    bench = spark.createDataFrame([*items, (50, None), (51, "")], "item_id long, text string")
    got = decontaminate.contaminated(docs_df, bench)
    assert {(r.doc_id, r.item_id) for r in got.collect()} == want
    left = {r.doc_id for r in decontaminate.drop_contaminated(docs_df, bench).collect()}
    assert left == {d for d, _ in docs} - {d for d, _ in want}
    assert decontaminate.contaminated(docs_df, bench.limit(0)).collect() == []
    assert decontaminate.contaminated(docs_df.limit(0), bench).collect() == []
    assert decontaminate.contaminated(spark.createDataFrame(ODD, SCHEMA), bench).collect() == []


def plain_words(text):
    return re.findall("[a-z0-9]+", (text or "").lower())


def test_decontamination_against_every_alignment(spark):
    """Every document against every item by plain dynamic programming: copies with words inserted, dropped, replaced, moved apart."""
    rng = np.random.default_rng(12)
    items = [(f"item-{i}", " ".join(fresh(rng, n))) for i, n in enumerate((40, 40, 25, 12, 8, 30))]
    docs = []
    for d in range(60):
        words = items[d % 6][1].split()
        kind = d % 5
        if kind == 0:  # foreign words in the middle, up to what the threshold allows and beyond
            cut = len(words) // 2
            words[cut:cut] = fresh(rng, int(rng.integers(0, len(words))))
        elif kind == 1:
            words = [w for w in words if rng.random() > 0.15]
        elif kind == 2:
            words = [w if rng.random() > 0.15 else fresh(rng, 1)[0] for w in words]
        elif kind == 3:
            words = words[: int(len(words) * rng.uniform(0.4, 0.9))]
        body = fresh(rng, 30)
        body[10:10] = words
        docs.append((d, " ".join(body)))
    docs += [(100, None), (101, ""), (None, items[0][1]), (102, items[1][1]), (102, items[1][1])]
    want = set()
    for d, t in docs:
        for i, text in items:
            a = plain_words(text)
            if t and brute_smith_waterman(a, plain_words(t)) >= decontaminate.THRESHOLD * decontaminate.MATCH * len(a):
                want.add((d, i))
    df = spark.createDataFrame([(d, t, "x", 1.0) for d, t in docs], "doc_id long, text string, item_id string, score double").repartition(4)
    bench = spark.createDataFrame(
        [(i, t, 3) for i, t in items] + [(None, items[0][1], 1), ("empty", "", 2), ("null", None, 2)], "item_id string, text string, doc_id int",
    )
    got = {(r.doc_id, r.item_id): r.score for r in decontaminate.contaminated(df, bench).collect()}
    # Words are all their own here, so a copy that keeps 0.6 of an item nearly always keeps three words in a row.
    assert set(got) <= want and len(got) >= 0.97 * len(want) and {(d, i) for d, i in want if d is None or d % 5 in (0, 3)} <= set(got)
    assert any(d is not None and d < 60 and d % 5 == 0 and got[(d, i)] < 0.75 for d, i in got)
    texts = dict(items)
    for (d, i), score in got.items():
        best = max(brute_smith_waterman(plain_words(texts[i]), plain_words(t)) for e, t in docs if e == d)
        assert abs(score - best / (decontaminate.MATCH * len(plain_words(texts[i])))) < 1e-9
    left = decontaminate.drop_contaminated(df, bench)
    assert left.schema == df.schema and sorted((r.doc_id for r in left.collect()), key=str) == sorted((d for d, _ in docs if d not in {x for x, _ in got}), key=str)


def test_decontamination_in_parts_gives_the_same(spark, sf, monkeypatch):
    docs, bench = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    whole = {(r.doc_id, r.item_id) for r in decontaminate.contaminated(docs, bench).collect()}
    monkeypatch.setattr(decontaminate, "PART_WORDS", 600)
    assert {(r.doc_id, r.item_id) for r in decontaminate.contaminated(docs, bench).collect()} == whole
    plain = [(i.item_id, i.text) for i in bench.collect()]
    assert whole >= {(d.doc_id, i) for d in docs.collect() for i, t in plain if d.text and t in d.text}
