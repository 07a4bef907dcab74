"""Quality classification from weak labels.

1. Heuristic labellers vote "bad" or abstain on each document: symbols, capitals, exclamation marks, bars, repeated words,
   repeated lines, very short text, and a lexicon of words and prefixes that a bounded sample of labelled rows shows to be toxic.
2. Votes of all documents are counted by pattern (2^labellers patterns at most). Expectation-maximisation over the patterns
   estimates how often each labeller fires on good documents and on each kind of bad ones, and the share of each; rows with
   a known label keep it (the label restricts the classes, in every round).
3. Posteriors train a linear scorer over hashed words, prefixes and votes: those of the labelled sample, in which EM holds the
   known labels, and those of DRAWN documents without one, which their votes decide; these train without their votes, so that
   words have to carry what votes say. Logistic loss with an L1 penalty, so that few weights stay and a document's distinct
   hits are cheap to find. A document counts as much as its posterior is sure.
4. Every whole document is scored.

Bounds: at most SAMPLE labelled rows (those with the smallest hash of their id) and about DRAWN others (by a hash of id and
text) train; the weights have DIMS values. Votes, patterns and EM take in every document.

Defined results: null or empty text is bad (it has nothing to keep) with score 1; without labels the scorer learns from the
posteriors of the votes alone; of rows that repeat a labelled id one is sampled, the one whose text has the least hash; repeated
rows give repeated rows; a score at the threshold is rejected; a text of any length is read whole; an empty table gives none;
label rows that contradict each other count as bad; a kept column that has the name of a result column gives way to it.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import PUNCTUATION, Words, chunks, distinct_by, free_name, mix, strings

SAMPLE, DRAWN, DIMS, PREFIXES, THRESHOLD = 3_000, 2_000, 1 << 20, (4, 5, 6, 7, 8), 0.5
#: Weight of a posterior without a label beside a known one.
SOFT = 0.3
LABELLERS = ("symbols", "capitals", "exclamations", "bars", "repeats", "sameness", "tiny", "lexicon")
_MODELS: dict = {}
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#$%&*@^~+=<>{}[]\\_"]] = True


def features(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """Hashed features below DIMS and the text of each: every word, and its first bytes, as many as PREFIXES say."""
    doc, size = words.doc_of(), words.ends - words.starts
    low = words.buf
    ids, of = [words.hashes], [doc]
    for n in PREFIXES:
        long = np.flatnonzero(size >= n)
        value = np.zeros(long.size, np.uint64)
        for j in range(n):
            b = low[words.starts[long] + j]
            value |= np.where((b >= 65) & (b <= 90), b + 32, b).astype(np.uint64) << np.uint64(8 * j)
        ids.append(mix(value ^ np.uint64(n)))
        of.append(doc[long])
    return (np.concatenate(ids) & np.uint64(DIMS - 1)).astype(np.int64), np.concatenate(of)


def shape_votes(buf: np.ndarray, at: np.ndarray, words: Words) -> np.ndarray:
    """Votes of all labellers but the lexicon, a row for each text."""
    n = at.size - 1
    size = np.maximum(np.diff(at), 1)
    n_words = np.diff(words.bounds)

    def share(mask: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(mask, dtype=np.int64)])
        return (total[at[1:]] - total[at[:-1]]) / size

    upper, lower = share((buf >= 65) & (buf <= 90)), share((buf >= 97) & (buf <= 122))
    doc, h = words.doc_of(), words.hashes
    same = np.zeros(h.size, bool)
    if h.size:
        same[1:] = (h[1:] == h[:-1]) & (doc[1:] == doc[:-1])
    again = np.bincount(doc[same], minlength=n) / np.maximum(n_words, 1)
    d, _ = distinct_by(doc, h)
    few = np.bincount(d, minlength=n) / np.maximum(n_words, 1)
    votes = np.stack(
        [
            share(_SYMBOL[buf]) > 0.05, (upper > 0.5 * (upper + lower)) & (upper > 0.1), share(buf == 33) > 0.03, share(buf == 124) > 0.03,
            again > 0.2, (few < 0.2) & (n_words >= 50) & (n_words < 2000), n_words < 3, np.zeros(n, bool),
        ],
        1,
    )
    return votes


@dataclass
class QualityModel:
    """Everything that scoring needs; the weights are an array of DIMS values."""

    lexicon: np.ndarray = field(default_factory=lambda: np.zeros(DIMS, bool))
    weights: np.ndarray = field(default_factory=lambda: np.zeros(DIMS, np.float32))
    vote_weights: np.ndarray = field(default_factory=lambda: np.zeros(len(LABELLERS)))
    bias: float = 0.0
    fires: np.ndarray | None = None  # labeller x (good, one bad class for each labeller): how often it fires
    shares: np.ndarray | None = None  # of the classes

    def votes(self, texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, tuple[np.ndarray, np.ndarray]]]:
        for lo, hi, buf, at in chunks(texts):
            words = Words(buf, at, lower=True, between=PUNCTUATION)
            ids, of = features(words)
            votes = shape_votes(buf, at, words)
            hit = np.flatnonzero(self.lexicon[ids])
            d, _ = distinct_by(of[hit], ids[hit])
            votes[:, -1] = np.bincount(d, minlength=hi - lo) >= 2
            yield lo, hi, votes, (ids, of)

    def score(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Probability of being bad, and the votes as a bit pattern."""
        p, patterns = np.zeros(len(texts)), np.zeros(len(texts), np.int64)
        for lo, hi, votes, (ids, of) in self.votes(texts):
            hit = np.flatnonzero(self.weights[ids])
            d, f = distinct_by(of[hit], ids[hit])
            z = self.bias + votes @ self.vote_weights + np.bincount(d, weights=self.weights[f], minlength=hi - lo)
            p[lo:hi] = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
            patterns[lo:hi] = votes @ (1 << np.arange(len(LABELLERS)))
        return p, patterns


def fit_labellers(patterns: np.ndarray, gold: np.ndarray, n: np.ndarray, rounds: int = 200) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """EM over counted vote patterns; gold is 0, 1 or -1 (unknown). Gives firing rates (labeller x class), shares and P(bad).

    Bad documents are bad in different ways, so labellers don't fire independently given "bad": class 0 is good, and there is
    one bad class for each labeller, which starts as the documents that it fires on first. A known label restricts the classes.
    """
    m = len(LABELLERS)
    votes = (patterns[:, None] >> np.arange(m)) & 1
    allowed = np.ones((n.size, m + 1))
    allowed[gold == 0, 1:] = 0
    allowed[gold == 1, 0] = 0
    start = np.full((n.size, m + 1), 0.01)
    start[:, 0] = np.where(votes.any(1), 0.05, 0.95)
    start[np.arange(n.size), 1 + votes.argmax(1)] += np.where(votes.any(1), 0.9, 0.0)
    z = start * allowed
    z /= z.sum(1, keepdims=True)
    for _ in range(rounds):
        w = n[:, None] * z
        # A weak prior: a labeller fires on 0.5 % of good documents, on 90 % of its own bad class and 10 % of the others.
        expected = np.full((m, m + 1), 0.1)
        expected[:, 0] = 0.005
        expected[np.arange(m), 1 + np.arange(m)] = 0.9
        fires = (votes.T @ w + expected * 5) / (w.sum(0) + 5)
        shares = (w.sum(0) + 1) / (n.sum() + m + 1)
        new = posterior_classes(fires, shares, votes) * allowed
        new /= np.maximum(new.sum(1, keepdims=True), 1e-300)
        moved, z = np.abs(new - z).max(initial=0), new
        if moved < 1e-9:
            break
    return fires, shares, 1 - z[:, 0]


def posterior_classes(fires: np.ndarray, shares: np.ndarray, votes: np.ndarray) -> np.ndarray:
    log = votes @ np.log(fires) + (1 - votes) @ np.log(1 - fires) + np.log(shares)
    p = np.exp(log - log.max(1, keepdims=True))
    return p / p.sum(1, keepdims=True)


def learn_lexicon(row: np.ndarray, feature: np.ndarray, toxic: np.ndarray) -> np.ndarray:
    """Features that stand in at least 6 toxic rows of the sample and hardly in any other."""
    out = np.zeros(DIMS, bool)
    all_of = np.bincount(feature, minlength=DIMS)
    bad_of = np.bincount(feature[toxic[row]], minlength=DIMS)
    out[(bad_of >= 6) & (bad_of >= 0.95 * all_of)] = True
    return out


def fit_scorer(
    row: np.ndarray, feature: np.ndarray, votes: np.ndarray, target: np.ndarray, weight: np.ndarray, start: np.ndarray, bias: float, rounds: int = 80,
    rate: float = 0.3, support: float = 4.0,
) -> tuple[np.ndarray, np.ndarray, float]:
    """Logistic regression on presence features and votes, adaptive steps, from the label model's own log-odds.

    The L1 penalty on hashed weights is that of `support` documents, so a feature seen in fewer can't be learned by heart.
    """
    n = target.size
    often = np.bincount(feature, minlength=DIMS) >= support
    keep = often[feature]
    row, feature = row[keep], feature[keep]
    names, column = np.unique(feature, return_inverse=True)
    w, v, b = np.zeros(names.size), start.copy(), bias
    gw, gv, gb = np.full(names.size, 1e-10), np.full(v.size, 1e-6), 1e-6
    for _ in range(rounds):
        z = b + votes @ v + np.bincount(row, weights=w[column], minlength=n)
        r = weight * (1 / (1 + np.exp(-np.clip(z, -40, 40))) - target) / n
        g = np.bincount(column, weights=r[row], minlength=names.size)
        g_v, g_b = votes.T @ r, r.sum()
        gw, gv, gb = gw + g * g, gv + g_v * g_v, gb + g_b * g_b
        step = rate / np.sqrt(gw)
        w = w - step * g
        w = np.sign(w) * np.maximum(np.abs(w) - step * support / n, 0)
        v -= 0.1 * rate / np.sqrt(gv) * g_v
        b -= 0.1 * rate / np.sqrt(gb) * g_b
    out = np.zeros(DIMS, np.float32)
    out[names] = np.where(np.abs(w) >= 0.05, w, 0)
    return out, v, b


def sampled(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, most: int, drawn: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct features (row, feature), shape votes, labels (1 bad, 0 good, -1 none) and toxic flags of at most `most` labelled
    documents and about `drawn` others, on the driver."""
    known = labels.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(
        F.max(F.when((F.col("quality") == 0) | (F.col("toxic") == 1), 1).otherwise(0)).alias("bad"),
        F.max(F.coalesce("toxic", F.lit(0))).alias("toxic"),
    )
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
    blank = QualityModel()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            packed, shape = [], []
            for lo, hi, votes, (ids, of) in blank.votes(batch.column(0)):
                d, f = distinct_by(of, ids)
                cut = np.searchsorted(d, np.arange(hi - lo + 1))
                packed += [f[a:b].astype(np.uint32).tobytes() for a, b in zip(cut[:-1], cut[1:])]
                shape += (votes @ (1 << np.arange(len(LABELLERS)))).tolist()
            yield pa.RecordBatch.from_arrays([pa.array(packed, pa.binary()), pa.array(shape, pa.int64()), *batch.columns[1:]], ["features", "votes", "bad", "toxic"])

    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    # The chosen rows are at most `most`, so both the broadcast and what comes back are bounded.
    of_label = rows.join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(
        F.min(F.struct(F.xxhash64("text").alias("h"), "text")).alias("least"), F.max("bad").alias("bad"), F.max("toxic").alias("toxic"),
    )
    of_label = of_label.select(F.col("least.text").alias("text"), F.col("bad").cast("int").alias("bad"), F.col("toxic").cast("int").alias("toxic"))
    share = drawn / max(docs.count(), 1)
    # One of each text, so that a large group of copies counts once.
    others = rows.where(F.xxhash64(F.lit("drawn"), "doc_id", "text") / F.lit(2.0**64) + 0.5 < share).join(F.broadcast(chosen), "doc_id", "left_anti").select("text").distinct()
    others = others.select("text", F.lit(-1).alias("bad"), F.lit(0).alias("toxic"))
    got = of_label.unionByName(others).mapInArrow(run, "features binary, votes long, bad int, toxic int").toArrow()
    sets = [np.frombuffer(x, np.uint32).astype(np.int32) for x in got.column(0).to_pylist()]
    row = np.repeat(np.arange(len(sets), dtype=np.int32), [x.size for x in sets])
    votes = (got.column(1).to_numpy()[:, None] >> np.arange(len(LABELLERS))) & 1
    return row, np.concatenate(sets) if sets else np.zeros(0, np.int32), votes, got.column(2).to_numpy(), got.column(3).to_numpy().astype(bool)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", sample: int = SAMPLE, drawn: int = DRAWN) -> QualityModel:
    row, feature, votes, gold, toxic = sampled(docs, labels, id_col, text_col, sample, drawn)
    of_label = gold[row] >= 0
    model = QualityModel(lexicon=learn_lexicon(row[of_label], feature[of_label], toxic))
    if gold.size:
        votes[:, -1] = np.bincount(row[model.lexicon[feature]], minlength=gold.size) >= 2
    counted = vote_patterns(docs, model, text_col)  # every document; at most 2^labellers rows come back
    place, known = votes @ (1 << np.arange(len(LABELLERS))), gold >= 0
    pattern = np.concatenate([counted[:, 0], place[known]])
    n = np.concatenate([counted[:, 1].astype(float), np.ones(int(known.sum()))])
    model.fires, model.shares, posterior = fit_labellers(pattern, np.concatenate([np.full(len(counted), -1), gold[known]]), n)
    single = np.vstack([np.zeros(len(LABELLERS), np.int64), np.eye(len(LABELLERS), dtype=np.int64)])
    good = np.clip(posterior_classes(model.fires, model.shares, single)[:, 0], 1e-4, 1 - 1e-4)
    odds = np.log((1 - good) / good)  # of no vote, and of each vote alone
    model.bias, model.vote_weights = float(odds[0]), np.maximum(odds[1:] - odds[0], 0)
    if gold.size:
        target = 1 - posterior_classes(model.fires, model.shares, votes)[:, 0]
        target[known] = posterior[len(counted) :]
        sure = np.where(known, 1.0, np.abs(2 * target - 1) * SOFT)
        seen = np.where(known[:, None], votes, 0).astype(float)
        model.weights, model.vote_weights, model.bias = fit_scorer(row, feature, seen, target, sure, model.vote_weights, model.bias)
    return model


def vote_patterns(docs: DataFrame, model: QualityModel, text_col: str) -> np.ndarray:
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << len(LABELLERS), np.int64)
        for batch in batches:
            for _, _, votes, _ in sent.value.votes(batch.column(0)):
                total += np.bincount(votes @ (1 << np.arange(len(LABELLERS))), minlength=total.size)
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(total[seen])], ["pattern", "n"])

    rows = docs.select(text_col).mapInArrow(run, "pattern long, n long").groupBy("pattern").agg(F.sum("n")).collect()
    return np.array([[r[0], r[1]] for r in rows], np.int64).reshape(-1, 2)


def score_documents(docs: DataFrame, model: QualityModel, keep: list[str], text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The kept columns with bad_score (0 to 1), votes (bit pattern of LABELLERS) and rejected."""
    key, sent = uuid.uuid4().hex, docs.sparkSession.sparkContext.broadcast(model)
    keep = [c for c in keep if c.lower() not in ("bad_score", "votes", "rejected")]
    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key not in _MODELS:
            _MODELS.clear()
            _MODELS[key] = sent.value
        for batch in batches:
            p, patterns = _MODELS[key].score(batch.column(len(keep)))
            texts = batch.column(len(keep))
            p = np.where(np.diff(strings(texts)[1]) == 0, 1.0, p)
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[: len(keep)], pa.array(p), pa.array(patterns), pa.array(p >= threshold)], [*keep, "bad_score", "votes", "rejected"],
            )

    return docs.select(*keep, F.col(text_col).alias(free_name(docs, "text"))).mapInArrow(run, f"{kinds}, bad_score double, votes long, rejected boolean")


def keep_good(docs: DataFrame, model: QualityModel, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs that the model doesn't reject, unchanged."""
    at, key, sent = docs.columns.index(text_col), uuid.uuid4().hex, docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key not in _MODELS:
            _MODELS.clear()
            _MODELS[key] = sent.value
        for batch in batches:
            p, _ = _MODELS[key].score(batch.column(at))
            yield batch.filter(pa.array((p < threshold) & (np.diff(strings(batch.column(at))[1]) > 0)))

    return docs.mapInArrow(run, docs.schema)
