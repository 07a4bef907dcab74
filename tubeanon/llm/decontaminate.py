"""Benchmark decontamination: rare n-gram seeds, then Smith-Waterman alignment.

The n-grams of all benchmark items are counted over the whole corpus (each task adds up hits of that fixed list, so only
counts move). Per item the rare ones become seeds, the rarer half of them however common they are. A second scan finds seed
hits in every document; hits of an item whose diagonals differ by no more than the gaps that the threshold allows form one
passage, with as much room on both sides, and a local alignment of words between item and passage, for many passages at
once, gives a score: matches less mismatches and gaps, as a share of the item's length. Edited or paraphrased copies keep
enough words in order to reach THRESHOLD; what has no SEED words in a row left is beyond the seeds.

The benchmark is handled in parts of at most PART_WORDS words, so that what is broadcast has a bound; the scans repeat for
each part, whose results are written before the next one is sent.

Defined results: null or empty texts and items match nothing; an item of fewer words than a seed is one seed as a whole; items
without an id are left out, ids of any type stay as they are; of several alignments of one document and item the best counts,
of equal ones the first; repeated rows give repeated results; a text of any length is read whole, and pairs of items and
passages are aligned in lots of bounded size; an empty table on either side gives none; further columns stay or are ignored,
whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import PUNCTUATION, Words, chunks, materialise, shingles

#: LOT: words of the passages that are aligned at once.
SEED, RARE_SHARE, RARE_COUNT, THRESHOLD, PART_WORDS, LOT = 3, 0.002, 1_000, 0.6, 2_000_000, 65_536
MATCH, MISMATCH, GAP = 2, -1, -1
_FILTER_BITS = 20


class Items:
    """Benchmark items as word hashes, with their n-grams."""

    def __init__(self, ids: pa.Array, texts: list[str]):
        self.ids, self.words = ids, []
        grams, item, place = [], [], []
        for k, text in enumerate(texts):
            for _, _, buf, at in chunks(pa.array([text], pa.string())):
                w = Words(buf, at, lower=True, between=PUNCTUATION)
                g, _ = shingles(w, SEED)
                self.words.append(w.hashes)
                grams.append(g), item.append(np.full(g.size, k)), place.append(np.arange(g.size))
        self.gram, self.item, self.place = (np.concatenate(x) if x else np.zeros(0, t) for x, t in ((grams, np.uint64), (item, np.int64), (place, np.int64)))
        self.known = np.unique(self.gram)

    def rare(self, frequency: np.ndarray, docs: int, threshold: float) -> "Seeds":
        """Seeds: rare n-grams, and the rarer half of each item's in any case."""
        often = frequency[np.searchsorted(self.known, self.gram)]
        order = np.lexsort((often, self.item))
        rank = np.arange(order.size) - np.searchsorted(self.item[order], self.item[order])
        keep = np.zeros(order.size, bool)
        keep[order] = 2 * rank <= np.bincount(self.item, minlength=len(self.ids))[self.item[order]]
        keep |= often <= max(RARE_SHARE * docs, RARE_COUNT)
        return Seeds(self, np.flatnonzero(keep), threshold)


def membership(values: np.ndarray) -> np.ndarray:
    table = np.zeros(1 << _FILTER_BITS, bool)
    table[(values & np.uint64((1 << _FILTER_BITS) - 1)).astype(np.int64)] = True
    return table


def lookup(sorted_values: np.ndarray, table: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions in wanted that occur in sorted_values, and where."""
    maybe = np.flatnonzero(table[(wanted & np.uint64((1 << _FILTER_BITS) - 1)).astype(np.int64)])
    if not maybe.size or not sorted_values.size:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    at = np.minimum(np.searchsorted(sorted_values, wanted[maybe]), sorted_values.size - 1)
    ok = sorted_values[at] == wanted[maybe]
    return maybe[ok], at[ok]


class Seeds:
    def __init__(self, items: Items, chosen: np.ndarray, threshold: float):
        self.threshold = threshold
        order = chosen[np.argsort(items.gram[chosen], kind="stable")]
        self.items, self.gram = items, items.gram[order]
        self.item, self.place = items.item[order], items.place[order]
        self.table = membership(self.gram)
        self.first = np.flatnonzero(np.concatenate([[True], self.gram[1:] != self.gram[:-1]])) if self.gram.size else np.zeros(0, np.int64)
        self.unique = self.gram[self.first]
        self.many = np.diff(np.append(self.first, self.gram.size))

    def passages(self, words: Words) -> tuple[np.ndarray, ...]:
        """(text, item, first word, end word) of stretches that may hold a copy."""
        value, of = shingles(words, SEED)
        hit, at = lookup(self.unique, self.table, value)
        if not hit.size:
            return tuple(np.zeros(0, np.int64) for _ in range(4))
        # Word position of each shingle: shingles of a text are numbered from its first word.
        start = hit - np.searchsorted(of, of[hit]) + words.bounds[of[hit]]
        n = self.many[at]
        pick = np.repeat(self.first[at], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        text, item, diagonal = np.repeat(of[hit], n), self.item[pick], np.repeat(start, n) - self.place[pick]
        order = np.lexsort((diagonal, item, text))
        text, item, diagonal = text[order], item[order], diagonal[order]
        size = np.array([w.size for w in self.items.words], np.int64)
        # A score of the threshold leaves room for so many words of gaps, in all.
        room = np.ceil((1 - self.threshold) * MATCH / -GAP * size).astype(np.int64) + 1
        new = np.ones(text.size, bool)
        new[1:] = (text[1:] != text[:-1]) | (item[1:] != item[:-1]) | (diagonal[1:] - diagonal[:-1] > room[item[1:]])
        first = np.flatnonzero(new)
        last = np.append(first[1:], text.size) - 1
        text, item = text[first], item[first]
        slack = room[item] + SEED
        lo = np.maximum(diagonal[first] - slack, words.bounds[text])
        hi = np.minimum(diagonal[last] + size[item] + slack, words.bounds[text + 1])
        return text, item, lo, hi


def align(items: list[np.ndarray], passages: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Best local alignment score of each pair, and where it ends in the passage; all pairs advance together, an item word at a time."""
    n = len(items)
    rows, cols = max(map(len, items)), max(map(len, passages))
    a, b = np.zeros((n, rows), np.uint64), np.ones((n, cols), np.uint64)
    used = np.zeros((n, rows), bool)
    for k, (x, y) in enumerate(zip(items, passages)):
        a[k, : len(x)], b[k, : len(y)], used[k, : len(x)] = x, y, True
        b[k, len(y) :] = np.uint64(0xFFFFFFFFFFFFFFFF)
    before, best, end = np.zeros((n, cols + 1), np.int32), np.zeros(n, np.int32), np.zeros(n, np.int64)
    ramp = -GAP * np.arange(cols + 1, dtype=np.int32)
    for i in range(rows):
        step = np.where(b == a[:, i, None], MATCH, MISMATCH).astype(np.int32)
        here = np.zeros_like(before)
        here[:, 1:] = np.maximum(before[:, :-1] + step, before[:, 1:] + GAP)
        np.maximum(here, 0, out=here)
        here = np.maximum.accumulate(here + ramp, axis=1) - ramp  # gaps along the passage
        here = np.where(used[:, i, None], here, before)
        top = here.argmax(1)
        value = here[np.arange(n), top]
        better = value > best
        best, end = np.where(better, value, best), np.where(better, top, end)
        before = here
    return best, end


def aligned_scores(seeds: Seeds, words: Words, found: tuple[np.ndarray, ...], most: int = LOT) -> tuple[np.ndarray, np.ndarray]:
    text, item, lo, hi = found
    score, end = np.zeros(text.size), np.zeros(text.size, np.int64)
    order = np.argsort(hi - lo, kind="stable")  # pairs of like size together
    sizes, s = (hi - lo)[order], 0
    while s < order.size:
        # A lot's columns are those of its longest passage.
        many = np.arange(1, min(256, order.size - s) + 1) * sizes[s : s + 256]
        k = order[s : s + max(1, int(np.searchsorted(many, most, side="right")))]
        s += k.size
        own = [seeds.items.words[i] for i in item[k]]
        best, at = align(own, [words.hashes[a:b] for a, b in zip(lo[k], hi[k])])
        score[k] = best / (MATCH * np.array([max(x.size, 1) for x in own]))
        end[k] = lo[k] + at
    return score, end


def item_parts(benchmark: DataFrame, id_col: str, text_col: str) -> Iterator[Items]:
    """Benchmark items in parts of a bounded number of words; rows stream to the driver one partition at a time."""
    chosen = benchmark.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where(F.col("id").isNotNull() & F.col("text").isNotNull())
    kind = to_arrow_type(chosen.schema["id"].dataType)
    ids, texts, size = [], [], 0
    for r in chosen.toLocalIterator():
        ids.append(r[0]), texts.append(r[1])
        size += r[1].count(" ") + 1
        if size > PART_WORDS:
            yield Items(pa.array(ids, kind), texts)
            ids, texts, size = [], [], 0
    if ids:
        yield Items(pa.array(ids, kind), texts)


def gram_frequencies(docs: DataFrame, text_col: str, known: np.ndarray) -> tuple[np.ndarray, int]:
    """Occurrences of each known n-gram over all documents, and the number of documents."""
    sent = docs.sparkSession.sparkContext.broadcast(known)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = sent.value
        table, total, n = membership(known), np.zeros(known.size, np.int64), 0
        for batch in batches:
            n += batch.num_rows
            for _, _, buf, at in chunks(batch.column(0)):
                value, _ = shingles(Words(buf, at, lower=True, between=PUNCTUATION), SEED)
                total += np.bincount(lookup(known, table, value)[1], minlength=known.size)
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(seen, -1)), pa.array(np.append(total[seen], n))], ["gram", "n"])

    out, docs_seen = np.zeros(known.size, np.int64), 0
    for g, n in docs.select(text_col).mapInArrow(run, "gram long, n long").groupBy("gram").agg(F.sum("n")).collect():
        if g < 0:
            docs_seen = n
        else:
            out[g] = n
    sent.unpersist()
    return out, docs_seen


def seed_parts(docs: DataFrame, benchmark: DataFrame, text_col: str, item_col: str, item_text: str, threshold: float) -> Iterator[Seeds]:
    for items in item_parts(benchmark, item_col, item_text):
        if items.gram.size:
            yield items.rare(*gram_frequencies(docs, text_col, items.known), threshold)


def with_last(parts: Iterator[Seeds]) -> Iterator[tuple[Seeds, bool]]:
    """Each part, and whether it is the last one."""
    held = None
    for part in parts:
        if held is not None:
            yield held, False
        held = part
    if held is not None:
        yield held, True


def copies(seeds: Seeds, texts: pa.Array, threshold: float) -> Iterator[tuple[np.ndarray, ...]]:
    """(row, item, score, end word within the text) of passages that reach the threshold."""
    for lo, _, buf, at in chunks(texts):
        words = Words(buf, at, lower=True, between=PUNCTUATION)
        found = seeds.passages(words)
        if found[0].size:
            score, end = aligned_scores(seeds, words, found)
            ok = np.flatnonzero(score >= threshold)
            yield lo + found[0][ok], seeds.items.ids.take(pa.array(found[1][ok])), score[ok], end[ok] - words.bounds[found[0][ok]]


def contaminated(
    docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text",
    threshold: float = THRESHOLD,
) -> DataFrame:
    """(id, item_id, score, end_word): documents that hold a copy of an item, each pair once with its best score."""
    spark = docs.sparkSession
    schema = f"id {docs.schema[id_col].dataType.simpleString()}, item_id {benchmark.schema[item_col].dataType.simpleString()}, score double, end_word long"
    out = spark.createDataFrame([], schema)
    for seeds, last in with_last(seed_parts(docs, benchmark, text_col, item_col, item_text, threshold)):
        sent = spark.sparkContext.broadcast(seeds)

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for row, item, score, end in copies(sent.value, batch.column(1), threshold):
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), item, pa.array(score), pa.array(end)], ["id", "item_id", "score", "end_word"])

        found = docs.select(id_col, text_col).mapInArrow(run, schema)
        if not last:
            found = materialise(found, "contaminated")
            sent.unpersist()
        out = out.unionByName(found)
    best = F.max(F.struct("score", (-F.col("end_word")).alias("back")))
    return out.groupBy("id", "item_id").agg(best.alias("b")).select(
        F.col("id").alias(id_col), "item_id", F.col("b.score").alias("score"), (-F.col("b.back")).alias("end_word"),
    )


def drop_contaminated(
    docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", threshold: float = THRESHOLD,
) -> DataFrame:
    """The rows of docs that hold no copy of an item, unchanged and unshuffled."""
    at = docs.columns.index(text_col)
    out = docs
    for seeds, last in with_last(seed_parts(docs, benchmark, text_col, item_col, item_text, threshold)):
        sent = docs.sparkSession.sparkContext.broadcast(seeds)

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                clean = np.ones(batch.num_rows, bool)
                for row, *_ in copies(sent.value, batch.column(at), threshold):
                    clean[row] = False
                yield batch.filter(pa.array(clean))

        out = out.mapInArrow(run, docs.schema)
        if not last:
            out = materialise(out, "decontaminated")
            sent.unpersist()
    return out
