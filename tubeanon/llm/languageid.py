"""Language identification by interpolated Kneser-Ney character models.

Texts become symbols (lower-cased letters and marks; any run of other characters is one boundary symbol). Each language gets
an order-4 model: 4-gram counts over all its training texts, summed per task and then over the cluster, give absolute
discounting with continuation counts for the lower orders. Each order is a sorted array of n-gram hashes beside its discounted
probabilities and backoff weights. A text's language has the lowest cross-entropy per symbol. About CALIBRATION whole training
texts of each language, drawn by a hash of id and text, calibrate the score's sharpness and, for each language, the
cross-entropy above which a prediction is rejected. A language of fewer than 20 such texts with a letter rejects nothing.

A model keeps every 4-gram of every language: a cut by frequency would bend discounts and backoff weights once the
corpus is large. So what is broadcast grows with the distinct 4-grams, not with the rows. Scoring looks at each distinct 4-gram of a chunk once for each language.

Defined results: null text, or text without a letter, is `und` with score 0; an empty training set makes every text `und`;
ties go to the first language in alphabetical order; repeated rows give repeated rows; an empty table to judge gives none; a
text of any length is scored whole, CHUNK_CHARS characters or one text at a time; other columns are never read, and a kept
column that has the name of a result column gives way to it.
"""

from __future__ import annotations

import unicodedata
import uuid
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import free_name, mix

ORDER, BITS = 4, 12
CALIBRATION = 1_000
CHUNK_CHARS = 1_000_000
_MASK = (1 << BITS) - 1
_MODELS: dict = {}


@lru_cache(maxsize=1)
def alphabet() -> tuple[np.ndarray, np.ndarray]:
    """Symbol of each code point (0: boundary; code points beyond the range are folded into it), and which are letters."""
    kinds = [unicodedata.category(chr(c))[0] for c in range(0x110000)]
    code = np.arange(0x110000, dtype=np.int64)
    fold = 1 + (code * 2654435761 >> 7) % _MASK
    spoken = np.array([k in "LM" for k in kinds])
    return np.where(spoken, np.where(code <= _MASK, code, fold), 0).astype(np.uint16), np.array([k == "L" for k in kinds])


def grams(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Packed 4-grams (most recent symbol lowest), the text of each, and which texts have a letter."""
    symbol, letter = alphabet()
    low = [(t or "").lower() for t in texts]
    code = np.frombuffer(("\n" + "\n".join(low) + "\n").encode("utf-32-le"), dtype=np.uint32)
    sizes = np.array([len(t) + 1 for t in low], np.int64)
    doc = np.repeat(np.arange(len(low)), sizes)
    has = np.zeros(len(low), bool)
    has[doc[letter[code[1:]]]] = True
    s = symbol[code]
    after = s[1:]
    first = np.zeros(after.size, bool)
    first[np.cumsum(sizes) - sizes] = True
    before = np.where(first, 0, s[:-1])
    keep = (after != 0) | (before != 0)  # runs of boundaries, and one at a text's start, count once
    seq, doc = after[keep].astype(np.int64), doc[keep]
    packed = seq.copy()
    for j in range(1, ORDER):
        earlier = np.zeros_like(seq)
        earlier[j:] = np.where(doc[j:] == doc[:-j], seq[:-j], 0)
        packed |= earlier << (BITS * j)
    return packed, doc, has


def text_chunks(texts: list[str | None], most: int = CHUNK_CHARS) -> Iterator[tuple[int, int]]:
    lo, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t or "") + 1
        if size >= most:
            yield lo, i + 1
            lo, size = i + 1, 0
    if lo < len(texts):
        yield lo, len(texts)


def count_grams(docs: DataFrame, lang_col: str, text_col: str) -> DataFrame:
    """(lang, gram, n) over all rows with a language: summed in each task before anything moves."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {}

        def out():
            for lang, (g, n) in held.items():
                yield pa.RecordBatch.from_arrays([pa.array([lang] * g.size, pa.string()), pa.array(g), pa.array(n)], ["lang", "gram", "n"])
            held.clear()

        for batch in batches:
            langs, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for lo, hi in text_chunks(texts):
                g, doc, _ = grams(texts[lo:hi])
                names, which = np.unique(np.array(langs[lo:hi], dtype=object).astype(str), return_inverse=True)
                of = which[doc]
                for k, lang in enumerate(names):
                    codes, u = pd.factorize(g[of == k])
                    n = np.bincount(codes, minlength=u.size)
                    if lang in held:
                        g0, n0 = held[lang]
                        codes, u = pd.factorize(np.concatenate([g0, u]))
                        n = np.bincount(codes, weights=np.concatenate([n0, n]), minlength=u.size).astype(np.int64)
                    held[lang] = (u, n)
            if sum(g.size for g, _ in held.values()) > 4_000_000:
                yield from out()
        yield from out()

    return docs.select(lang_col, text_col).where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def kneser_ney(gram: np.ndarray, n: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """For each order from 1 up: sorted n-gram hashes with discounted probabilities, sorted context hashes with backoff weights."""
    out, counts, keys = [], n.astype(float), gram
    for order in range(ORDER, 0, -1):
        n1, n2 = np.count_nonzero(counts == 1), np.count_nonzero(counts == 2)
        discount = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
        codes, contexts = pd.factorize(keys >> BITS)
        total = np.bincount(codes, weights=counts, minlength=contexts.size)
        kinds = np.bincount(codes, minlength=contexts.size)
        alpha, gamma = (counts - discount) / total[codes], discount * kinds / total
        h, c = mix(keys.astype(np.uint64)), mix(contexts.astype(np.uint64))
        i, j = np.argsort(h), np.argsort(c)
        out.append((h[i], alpha[i], c[j], gamma[j]))
        # Continuation counts: each distinct n-gram counts once for its suffix.
        codes, keys = pd.factorize(keys & ((1 << (BITS * (order - 1))) - 1)) if order > 1 else (codes, keys)
        counts = np.bincount(codes, minlength=keys.size).astype(float)
    return out[::-1]


def find(sorted_hashes: np.ndarray, values: np.ndarray, wanted: np.ndarray, missing: float) -> np.ndarray:
    if not sorted_hashes.size:
        return np.full(wanted.size, missing)
    at = np.minimum(np.searchsorted(sorted_hashes, wanted), sorted_hashes.size - 1)
    return np.where(sorted_hashes[at] == wanted, values[at], missing)


def log_probabilities(model: list, gram: np.ndarray) -> np.ndarray:
    """log2 of the interpolated probability of each 4-gram's last symbol; a uniform law stands under order 1."""
    p = np.full(gram.size, 1.0 / (1 << BITS))
    for order, (h, alpha, c, gamma) in enumerate(model, 1):
        key = gram & ((1 << (BITS * order)) - 1)
        p = find(h, alpha, mix(key.astype(np.uint64)), 0.0) + find(c, gamma, mix((key >> BITS).astype(np.uint64)), 1.0) * p
    return np.log2(p)


def cross_entropies(models: list, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Cross-entropy per symbol of each text under each model, and which texts have a letter."""
    out, letters = np.zeros((len(texts), len(models))), np.zeros(len(texts), bool)
    for lo, hi in text_chunks(texts):
        g, doc, letters[lo:hi] = grams(texts[lo:hi])
        codes, u = pd.factorize(g)
        n = np.maximum(np.bincount(doc, minlength=hi - lo), 1)
        for k, model in enumerate(models):
            out[lo:hi, k] = -np.bincount(doc, weights=log_probabilities(model, u)[codes], minlength=hi - lo) / n
    return out, letters


class LanguageModel:
    def __init__(self, langs: list[str], models: list):
        self.langs, self.models = langs, models
        self.sharpness, self.reject_above = 8.0, [np.inf] * len(langs)

    def calibrate(self, ce: np.ndarray, langs: list[str], quantile: float = 0.999) -> None:
        """Sharpness of the score by likelihood, and for each language the cross-entropy that training texts stay under; from
        texts' cross-entropies under each model and their languages."""
        truth = np.array([self.langs.index(x) for x in langs], int)
        place = np.lexsort((*ce.T, truth))  # sums in one order, whatever the partitioning
        ce, truth = ce[place], truth[place]
        if not truth.size:
            return
        best = None
        for s in (1.0, 2.0, 4.0, 8.0, 16.0, 32.0):
            z = -s * (ce - ce.min(1, keepdims=True))
            likelihood = (z[np.arange(truth.size), truth] - np.log(np.exp(z).sum(1))).sum()
            if best is None or likelihood > best[0]:
                best = likelihood, s
        self.sharpness = best[1]
        for k in range(len(self.langs)):
            own = ce[truth == k, k]
            if own.size >= 20:
                self.reject_above[k] = float(np.quantile(own, quantile)) * 1.15

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
        """Language, score, cross-entropy and rejection of each text."""
        if not self.langs:
            n = len(texts)
            return ["und"] * n, np.zeros(n), np.zeros(n), np.ones(n, bool)
        ce, letters = cross_entropies(self.models, texts)
        pick = ce.argmin(1)
        low = ce[np.arange(len(texts)), pick]
        share = 1 / np.exp(-self.sharpness * (ce - low[:, None])).sum(1)
        rejected = ~letters | (low > np.asarray(self.reject_above)[pick])
        return [self.langs[k] if ok else "und" for k, ok in zip(pick, letters)], np.where(letters, share, 0.0), np.where(letters, low, 0.0), rejected


def train(docs: DataFrame, lang_col: str = "lang", text_col: str = "text", id_col: str = "doc_id", calibration: int = CALIBRATION) -> LanguageModel:
    """Learns from every row with a language and a text."""
    # All distinct 4-grams come to the driver, 16 bytes and a name each.
    table = count_grams(docs, lang_col, text_col).orderBy("lang", "gram").toArrow()
    name = table.column(0).combine_chunks().dictionary_encode()
    names, which = name.dictionary.to_pylist(), name.indices.to_numpy()
    gram, n = table.column(1).to_numpy(), table.column(2).to_numpy()
    langs = sorted(names)
    found = LanguageModel(langs, [kneser_ney(gram[which == k], n[which == k]) for k in (names.index(x) for x in langs)])
    if langs:
        drawn = calibration_rows(docs, lang_col, text_col, id_col, calibration)
        asked = scored_sample(drawn, found).toArrow()
        ce = np.array(asked.column(1).to_pylist(), float).reshape(-1, len(langs))
        found.calibrate(ce, asked.column(0).to_pylist())
    return found


def calibration_rows(docs: DataFrame, lang_col: str, text_col: str, id_col: str, most: int) -> DataFrame:
    """(lang, text): about `most` whole texts of each language, those of the least hashes of id and text, wherever they stand;
    all of a language that has no more."""
    rows = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(
        F.col(lang_col).alias("lang"), F.col(text_col).alias("t"), F.xxhash64(id_col, text_col).alias("h"),
    )
    # One row for each language.
    share = rows.groupBy("lang").agg((F.lit(most) / F.count("*")).alias("share"))
    return rows.join(F.broadcast(share), "lang").where((F.col("h") / F.lit(2.0**64) + 0.5) < F.col("share")).select("lang", "t")


def scored_sample(drawn: DataFrame, model: LanguageModel) -> DataFrame:
    """(lang, ce): the cross-entropy of each text with a letter under every model; the texts stay on the executors."""
    key, sent = uuid.uuid4().hex, drawn.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key not in _MODELS:
            _MODELS.clear()
            _MODELS[key] = sent.value
        for batch in batches:
            ce, letters = cross_entropies(_MODELS[key].models, batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(letters)), pa.array(list(ce[letters]), pa.list_(pa.float64()))], ["lang", "ce"])

    return drawn.mapInArrow(run, "lang string, ce array<double>")


def identify(docs: DataFrame, model: LanguageModel, text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """The kept columns (default: doc_id) and lang_pred, score, cross_entropy, rejected, for every whole text."""
    keep = [c for c in keep or ["doc_id"] if c.lower() not in ("lang_pred", "score", "cross_entropy", "rejected")]
    key, sent = uuid.uuid4().hex, docs.sparkSession.sparkContext.broadcast(model)
    schema = ", ".join([*(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep), "lang_pred string, score double, cross_entropy double, rejected boolean"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key not in _MODELS:  # once for each worker process
            _MODELS.clear()
            _MODELS[key] = sent.value
        for batch in batches:
            lang, score, ce, rejected = _MODELS[key].predict(batch.column(len(keep)).to_pylist())
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[: len(keep)], pa.array(lang, pa.string()), pa.array(score), pa.array(ce), pa.array(rejected)],
                [*keep, "lang_pred", "score", "cross_entropy", "rejected"],
            )

    return docs.select(*keep, F.col(text_col).alias(free_name(docs, "text"))).mapInArrow(run, schema)
