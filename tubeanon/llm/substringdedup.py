"""Substring deduplication by seed and extend: documents meet on winnowed anchors, matches are extended both ways.

1. Anchors: every window of WINDOW words has SEED-word grams, and the leftmost of its least gram hash is its anchor. Consecutive
   windows of one anchor make up an occurrence: the document, where the anchor stands, and the words of those windows. Two
   equal windows have the same anchor at the same place. An anchor that stands in one document alone repeats nothing; only
   (anchor, least document, largest document) moves to find that out, and a bit filter of fixed size (FILTER_BITS) brings it
   back: a false hit costs time and never changes a result.
2. Join and extension: occurrences are joined on their anchor. In a group the occurrences of the least documents are the holders;
   every other one is extended against them to the left and to the right, word by word, until the first difference. Where
   both extensions together give WINDOW words or more, that stretch repeats one of a smaller document. What no holder covers becomes a
   holder itself, up to HOLDERS. A task does the same for GROUP windows of its own before anything moves, so that copies that
   it holds settle there.
3. What may be left: anchors in more than HOT documents are dealt over SALTS tasks, and a group may need more than HOLDERS
   holders. Only there, the windows that nothing covers go on one by one, by a 128-bit hash of their words, to the least
   document of all. So no pair of a group is ever a row, and no group is bound to one task.
4. Stretches return to their documents as intervals of words, where they are merged to maximal repeats.

Defined results: null or empty text has no words; repeated rows of one id don't count as copies of each other, and each loses
the same words; ties (several occurrences in the least document) change nothing; an empty table gives none; texts of fewer
than WINDOW words lose nothing; a text of any length is read whole, in one piece; ids must cast to long, rows without one
lose nothing; further columns stay, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Words, chunks, free_name, materialise, mix, release, run_hashes

#: GROUP: windows that a task extends together. HOT: documents of an anchor from which on it is dealt over SALTS tasks.
WINDOW, SEED, FILTER_BITS, GROUP = 50, 20, 26, 500_000
HOLDERS, HOT, SALTS, HOT_BITS = 16, 20_000, 64, 22


def sliding_min(h: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The least of every k values, and where its leftmost stands."""
    out, at, width = h, np.arange(h.size, dtype=np.int32), 1
    while width < k:
        step = min(width, k - width)
        right = out[step:] < out[: out.size - step]
        at = np.where(right, at[step:], at[: at.size - step])
        out = np.minimum(out[: out.size - step], out[step:])
        width += step
    return out, at


def window_anchors(words: Words, window: int, seed: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First word of every window within a text, its anchor's hash, and the anchor's first word."""
    least, where = sliding_min(run_hashes(words.hashes, seed), window - seed + 1)
    if not least.size:
        return np.zeros(0, np.int64), least, np.zeros(0, np.int64)
    at = np.flatnonzero(np.arange(least.size) + window <= words.bounds[1:][words.doc_of()[: least.size]])
    return at, least[at], where[at].astype(np.int64)


def anchor_documents(docs: DataFrame, id_col: str, text_col: str, window: int, seed: int) -> DataFrame:
    """(h, lo, hi, n): each anchor with the least and the largest document that holds it, and how often it stands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for lo, _, buf, at in chunks(batch.column(1)):
                words = Words(buf, at, lower=False)
                start, h, where = window_anchors(words, window, seed)
                new = np.ones(h.size, bool)
                new[1:] = where[1:] != where[:-1]
                yield pa.RecordBatch.from_arrays([pa.array(h[new].view(np.int64)), pa.array(ids[lo + words.doc_of()[start[new]]], pa.int64())], ["h", "doc"])

    rows = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long"), text_col).mapInArrow(run, "h long, doc long")
    return rows.groupBy("h").agg(F.min("doc").alias("lo"), F.max("doc").alias("hi"), F.count("*").alias("n"))


def bit_filter(hashes: DataFrame, bits: int) -> np.ndarray:
    """A filter of 2^bits bits that has a bit for every h: at most 2^bits / 64 words come to the driver."""
    slot = F.col("h").bitwiseAND((1 << bits) - 1)
    words = hashes.groupBy(F.shiftright(slot, 6).alias("word")).agg(F.bit_or(F.expr(f"shiftleft(1L, int(h & {63}))")).alias("value")).toArrow()
    out = np.zeros(1 << (bits - 6), np.int64)
    out[words.column(0).to_numpy()] = words.column(1).to_numpy()
    return out.view(np.uint64)


def passes(table: np.ndarray, h: np.ndarray) -> np.ndarray:
    slot = h & np.uint64(table.size * 64 - 1)
    return (table[(slot >> np.uint64(6)).astype(np.int64)] >> (slot & np.uint64(63))) & np.uint64(1) > 0


class Occurrence:
    """An anchor's stand in a document: windows first..first + extent have it, `left` words of `text` stand before it. A document
    that repeats itself has the same stand at several places: firsts."""

    __slots__ = ("doc", "firsts", "extent", "left", "text", "_words")

    def __init__(self, doc: int, firsts: list[int], extent: int, left: int, text: bytes):
        self.doc, self.firsts, self.extent, self.left, self.text, self._words = doc, firsts, extent, left, text, None

    @property
    def words(self) -> list[bytes]:
        if self._words is None:
            self._words = self.text.split(b" ")
        return self._words

    def same(self, other: "Occurrence") -> bool:
        return self.left == other.left and self.text == other.text

    def covered(self, holder: "Occurrence", window: int) -> tuple[int, int] | None:
        """First and last window (from 0) that the holder has, too: the match is extended from the anchor to both sides."""
        if self.same(holder):
            return 0, self.extent
        mine, other = self.words, holder.words
        left = 0
        for x, y in zip(mine[self.left - 1 :: -1] if self.left else (), other[holder.left - 1 :: -1] if holder.left else ()):
            if x != y:
                break
            left += 1
        right = 0
        for x, y in zip(mine[self.left :], other[holder.left :]):
            if x != y:
                break
            right += 1
        lo, hi = max(0, self.left - left), min(self.extent, self.left + right - window)
        return (lo, hi) if lo <= hi else None

    def stretches(self, spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
        return [(f + a, f + b) for f in self.firsts for a, b in spans]


def subtract(spans: list[tuple[int, int]], lo: int, hi: int) -> list[tuple[int, int]]:
    out = []
    for a, b in spans:
        if hi < a or lo > b:
            out.append((a, b))
            continue
        if a < lo:
            out.append((a, lo - 1))
        if b > hi:
            out.append((hi + 1, b))
    return out


class AnchorGroup:
    """The occurrences of one anchor, in order of document: extends each against the holders."""

    def __init__(self, window: int, most: int):
        self.window, self.most, self.holders, self.full = window, most, [], False

    def add(self, o: Occurrence) -> tuple[list[tuple[int, int]], list[tuple[int, int]]]:
        """Windows of o (from 0) that a smaller document has, and those that no holder is known to have."""
        gone, left, known = [], [(0, o.extent)], False
        for h in self.holders:
            if h.doc < o.doc and (found := o.covered(h, self.window)):
                rest = subtract(left, *found)
                if rest != left:
                    gone.append(found)
                    left = rest
                    if not left:
                        return gone, left
            elif h.doc == o.doc and h.same(o):
                known = True
        if not known:
            if len(self.holders) < self.most:
                self.holders.append(o)
            else:
                self.full = True
        return gone, left


def occurrences_of(words: Words, ids: np.ndarray, table: np.ndarray, window: int, seed: int) -> Iterator[tuple[int, Occurrence]]:
    """(anchor, occurrence) for the anchors that pass the filter."""
    start, h, where = window_anchors(words, window, seed)
    ok = passes(table, h)
    start, h, where = start[ok], h[ok], where[ok]
    if not start.size:
        return
    text = words.doc_of()[start]
    new = np.ones(start.size, bool)
    new[1:] = (where[1:] != where[:-1]) | (start[1:] != start[:-1] + 1) | (text[1:] != text[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], start.size) - 1
    data = words.buf.tobytes()
    lo, hi, base = start[first], start[last], words.bounds[text[first]]
    a, b = words.starts[lo], words.ends[hi + window - 1]
    rows = zip(
        h[first].view(np.int64).tolist(), ids[text[first]].tolist(), (lo - base).tolist(), (hi - base).tolist(), (where[first] - lo).tolist(),
        a.tolist(), b.tolist(),
    )
    for key, doc, i, j, left, x, y in rows:
        yield key, Occurrence(doc, [i], j - i, left, b" ".join(data[x:y].split()))


_KINDS = [pa.int64(), pa.int32(), pa.int64(), pa.list_(pa.int32()), pa.int32(), pa.int32(), pa.binary()]
_NAMES = ["h", "salt", "doc", "firsts", "extent", "before", "words"]


def anchored(docs: DataFrame, id_col: str, text_col: str, window: int, seed: int, bits: int) -> DataFrame:
    """(h, salt, doc, firsts, extent, before, words): the occurrences of repeated anchors that a task's own documents don't settle, and
    (words null) stretches that they do. salt is -1 where an anchor is one group."""
    spark = docs.sparkSession
    repeated = anchor_documents(docs, id_col, text_col, window, seed).where("lo <> hi").select("h", (F.col("n") > HOT).alias("hot"))
    repeated = materialise(repeated, "anchors")
    table = spark.sparkContext.broadcast(bit_filter(repeated, bits))
    hot = spark.sparkContext.broadcast(bit_filter(repeated.where("hot"), HOT_BITS))

    def settle(held: list[tuple[int, Occurrence]]) -> Iterator[pa.RecordBatch]:
        held.sort(key=lambda r: (r[0], r[1].doc, r[1].left, r[1].text))
        alone: list[tuple[int, Occurrence]] = []
        for key, o in held:
            if alone and key == alone[-1][0] and o.doc == alone[-1][1].doc and o.same(alone[-1][1]) and len(alone[-1][1].firsts) < 4096:
                alone[-1][1].firsts += o.firsts
            else:
                alone.append((key, o))
        held.clear()
        keys = np.array([k for k, _ in alone], np.int64)
        salted = passes(hot.value, keys.view(np.uint64))
        salts = np.where(salted, mix(np.array([o.doc for _, o in alone], np.int64).view(np.uint64)) % np.uint64(SALTS), np.uint64(0)).astype(np.int64) - ~salted
        out, size, now, group = [], 0, None, None
        for (key, o), salt in zip(alone, salts.tolist()):
            if key != now:
                now, group = key, AnchorGroup(window, HOLDERS)
            gone, left = group.add(o)
            # Stretches that are settled ride along under a key of their own.
            out += [(o.doc * 1_000_003 + lo, 0, o.doc, [lo], hi - lo, 0, None) for lo, hi in o.stretches(gone)]
            if left:
                out.append((key, salt, o.doc, o.firsts, o.extent, o.left, o.text))
                size += len(o.text)
            if size > 1 << 22:
                yield _batch(out)
                out, size = [], 0
        yield _batch(out)
        release()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for lo, hi, buf, at in chunks(batch.column(1)):
                for key, o in occurrences_of(Words(buf, at, lower=False), ids[lo:hi], table.value, window, seed):
                    held.append((key, o))
                    size += o.extent + 1
                if size > GROUP:
                    yield from settle(held)
                    size = 0
        if held:
            yield from settle(held)

    return docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long"), text_col).mapInArrow(
        run, "h long, salt int, doc long, firsts array<int>, extent int, before int, words binary",
    )


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows)) if rows else [()] * len(_NAMES)
    # A settled stretch's key wraps around: it only spreads the rows.
    cols[0] = [((k + (1 << 63)) % (1 << 64)) - (1 << 63) for k in cols[0]]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, _KINDS)], _NAMES)


def extended(rows: DataFrame, window: int) -> DataFrame:
    """(h1, h2, doc, lo, hi): stretches found by extension (hi set), and single windows that need the last step."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, group, held, out = None, None, [], []

        def single(o: Occurrence, spans: list[tuple[int, int]]) -> None:
            at = np.cumsum([0, *(len(w) + 1 for w in o.words)]).tolist()
            for a, b in spans:
                for i in range(a, b + 1):
                    d = xxhash.xxh3_128_digest(o.text[at[i] : at[i + window] - 1])
                    h1, h2 = int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True)
                    out.extend((h1, h2, o.doc, f + i, -1) for f in o.firsts)

        def close() -> None:
            """A group in one piece whose holders all fitted is settled; else what is left goes on."""
            if group is not None and (group.full or now[1] >= 0):
                for o, left in held:
                    single(o, left)
            held.clear()

        def flush() -> pa.RecordBatch:
            cols = list(zip(*out)) if out else [()] * 5
            out.clear()
            return pa.RecordBatch.from_arrays(
                [pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32()))], ["h1", "h2", "doc", "lo", "hi"],
            )

        for batch in batches:
            for h, salt, doc, firsts, extent, before, words in zip(*(c.to_pylist() for c in batch.columns)):
                if words is None:
                    out.append((h, doc, doc, firsts[0], firsts[0] + extent))
                    continue
                if (h, salt) != now:
                    close()
                    now, group = (h, salt), AnchorGroup(window, HOLDERS)
                o = Occurrence(doc, firsts, extent, before, words)
                gone, left = group.add(o)
                out += [(h ^ doc, lo, doc, lo, hi) for lo, hi in o.stretches(gone)]
                if left and (group.full or salt >= 0):
                    single(o, left)
                elif left:
                    held.append((o, left))
                if group.full and held:  # the holders so far go on, too
                    close()
            if len(out) > 20_000:
                yield flush()
        close()
        yield flush()
        release()

    dealt = rows.repartition("h", "salt").sortWithinPartitions("h", "salt", "doc", "before", "words")
    return dealt.mapInArrow(run, "h1 long, h2 long, doc long, lo int, hi int")


def removed_windows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, seed: int = SEED, bits: int = FILTER_BITS) -> DataFrame:
    """(doc, runs): for each document with repeats, the runs (lo, hi) of first words of windows that stand in a smaller document."""
    rows = extended(anchored(docs, id_col, text_col, window, seed, bits), window)
    settled = F.col("hi") >= 0
    least = F.min(F.when(~settled, F.col("doc"))).over(Window.partitionBy("h1", "h2"))
    gone = rows.withColumn("least", least).where(settled | (F.col("doc") > F.col("least")))
    runs = gone.select("doc", F.struct("lo", F.when(settled, F.col("hi")).otherwise(F.col("lo")).alias("hi")).alias("run"))
    return runs.groupBy("doc").agg(F.collect_set("run").alias("runs"))


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Maximal stretches of words [a, b) that the spans cover."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def kept_words(text: bytes | None, repeats: list[tuple[int, int]]) -> tuple[int, int, bytes]:
    """Words before, words removed, and the kept words joined by one space; repeats are maximal stretches of words."""
    words = (text or b"").split()
    kept, at = [], 0
    for a, b in repeats:
        kept += words[at:a]
        at = b
    kept += words[at:]
    return len(words), len(words) - len(kept), b" ".join(kept)


def with_runs(docs: DataFrame, id_col: str, text_col: str, window: int, seed: int) -> DataFrame:
    """docs and, as last columns, the first and last words of the runs of each."""
    doc = free_name(docs, "doc")
    gone = removed_windows(docs, id_col, text_col, window, seed).select(
        F.col("doc").alias(doc), F.transform("runs", lambda r: r["lo"]).alias(free_name(docs, "lo")),
        F.transform("runs", lambda r: r["hi"]).alias(free_name(docs, "hi")),
    )
    # The same plan at every size: a broadcast of the runs would grow with the data.
    return docs.join(gone.hint("merge"), F.col(id_col).cast("long") == F.col(doc), "left").drop(doc)


def _cut(texts: pa.Array, lo: pa.Array, hi: pa.Array, window: int) -> list[tuple[int, int, bytes]]:
    rows = zip(texts.cast(pa.large_binary()).to_pylist(), lo.to_pylist(), hi.to_pylist())
    return [kept_words(t, merged([(x, y + window) for x, y in zip(a, b)]) if a else []) for t, a, b in rows]


def dedup_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, seed: int = SEED) -> DataFrame:
    """(id, n_words, n_removed, kept_sha256) for each row of docs."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = _cut(*batch.columns[1:4], window)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0), pa.array([g[0] for g in got], pa.int64()), pa.array([g[1] for g in got], pa.int64()),
                    pa.array([hashlib.sha256(g[2]).hexdigest() for g in got], pa.string()),
                ],
                ["id", "n_words", "n_removed", "kept_sha256"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    out = with_runs(docs.select(id_col, text_col), id_col, text_col, window, seed).mapInArrow(digest, f"id {kind}, n_words long, n_removed long, kept_sha256 string")
    return out.withColumnRenamed("id", id_col)


def maximal_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, seed: int = SEED) -> DataFrame:
    """(doc, first_word, n_words): the removed stretches of each document, merged."""

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [
                (doc, a, b - a) for doc, runs in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for a,
                b in merged([(r["lo"], r["hi"] + window) for r in runs])
            ]
            yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], pa.int64()) for i in range(3)], ["doc", "first_word", "n_words"])

    return removed_windows(docs, id_col, text_col, window, seed).mapInArrow(merge, "doc long, first_word long, n_words long")
