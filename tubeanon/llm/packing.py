"""Sequence packing by non-negative least squares over a length histogram.

Each document's ids are cut into full windows and one remainder. Remainder lengths fall into BINS bins of equal width (a
length counts as its bin's upper edge). All combinations of at most DEPTH bins that fill a window exactly are enumerated; a
non-negative least-squares solve finds how often to use each so that the histogram is met; counts are rounded down, and what
is left is packed greedily, best fit, largest first, still on the histogram. The plan is a table of at most a few thousand
runs ("the next n pieces of bin b are slot s of n consecutive sequences"), so the driver holds nothing that grows with the
data; pieces find their slot by their rank in their bin, which is counted in hash buckets and never in one task per bin.

Defined results: null text is empty and gives one piece that holds the end id alone; a null id is kept; repeated rows are packed
each; ties in length go by id and place; an empty table gives no piece; texts of any length are cut; further columns of the
input are ignored, whatever their names.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, release
from .tokens import BPE_JSON, BPE_RANKS, encode, vocabulary

WINDOW, BINS, DEPTH, END_ID = 2048, 256, 3, 1


def combinations(bins: int, depth: int) -> np.ndarray:
    """All multisets of at most `depth` (1 to 3) bins that sum to `bins`; absent slots are 0. Largest bin first."""
    found = [[(bins, 0, 0)]]
    if depth >= 2:
        b = np.arange(1, bins // 2 + 1)
        found.append(np.stack([bins - b, b, np.zeros_like(b)], 1))
    if depth >= 3:
        b, c = np.meshgrid(np.arange(1, bins), np.arange(1, bins), indexing="ij")
        a = bins - b - c
        ok = (a >= b) & (b >= c)
        found.append(np.stack([a[ok], b[ok], c[ok]], 1))
    return np.concatenate([np.asarray(x, np.int64) for x in found])


def solve_nnls(combos: np.ndarray, histogram: np.ndarray, rounds: int = 600) -> np.ndarray:
    """x >= 0 that minimises |A x - histogram|, A[b, j] the times combination j uses bin b: an active-set solve.

    The passive set never exceeds the number of bins, so at most that many combinations are used, and rounding loses at most
    one window for each of them.
    """
    bins = histogram.size
    A = np.zeros((bins, len(combos)))
    for s in range(combos.shape[1]):
        used = combos[:, s] > 0
        np.add.at(A, (combos[used, s] - 1, np.flatnonzero(used)), 1)
    x, passive = np.zeros(len(combos)), []
    scale = max(histogram.max(initial=0), 1)
    for _ in range(rounds):
        gradient = A.T @ (histogram - A @ x)
        gradient[passive] = -np.inf
        j = int(np.argmax(gradient))
        if gradient[j] <= 1e-7 * scale or len(passive) >= bins:
            break
        passive.append(j)
        while True:
            P = A[:, passive]
            try:
                z = np.linalg.solve(P.T @ P, P.T @ histogram)
            except np.linalg.LinAlgError:
                z = np.linalg.lstsq(P, histogram, rcond=None)[0]
            if (z > 0).all():
                x[:] = 0
                x[passive] = z
                break
            old = x[passive]
            falling = z <= 0
            step = np.min(old[falling] / np.maximum(old[falling] - z[falling], 1e-300))
            new = np.maximum(old + step * (z - old), 0)
            x[:] = 0
            x[passive] = new
            kept = [p for p, v in zip(passive, new) if v > 1e-12]
            passive = kept if len(kept) < len(passive) else passive[:-1]
            if not passive:
                break
    return x


def packing_plan(histogram: np.ndarray, depth: int = DEPTH) -> list[tuple[int, int, int, int, int]]:
    """(bin, first rank, count, first sequence, slot): which sequences and slots the pieces of each bin take, rank by rank."""
    bins = histogram.size
    left = histogram.astype(np.int64).copy()
    taken, sequence, plan = np.zeros(bins + 1, np.int64), 0, []

    def use(pattern: list[int], times: int) -> None:
        nonlocal sequence
        for slot, b in enumerate(pattern):
            plan.append((b, int(taken[b]), times, sequence, slot))
            taken[b] += times
            left[b - 1] -= times
        sequence += times

    if left.sum():
        full = int(left[bins - 1])
        if full:
            use([bins], full)
        combos = combinations(bins, depth)
        combos = combos[np.all((combos == 0) | (left[np.maximum(combos, 1) - 1] > 0), axis=1)]
        if len(combos):
            x = solve_nnls(combos, left.astype(float))
            for j in np.argsort(-x, kind="stable"):
                pattern = [int(b) for b in combos[j] if b]
                times = min(int(np.floor(x[j] + 1e-6)), *(int(left[b - 1]) // pattern.count(b) for b in pattern))
                if times > 0:
                    use(pattern, times)
        while left.any():  # greedy on the histogram: the same pattern as often as it goes
            room, pattern, rest = bins, [], left.copy()
            while room:
                fits = np.flatnonzero(rest[:room])
                if not fits.size:
                    break
                b = int(fits[-1]) + 1
                pattern.append(b)
                rest[b - 1] -= 1
                room -= b
            use(pattern, min(int(left[b - 1]) // pattern.count(b) for b in set(pattern)))
    return plan


def tokenised_pieces(docs: DataFrame, id_col: str, text_col: str, json_path: str, ranks_path: str, window: int, end_id: int) -> DataFrame:
    """One row for each piece: full windows from the start of a document's ids, then the remainder."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at, start, length, crc, total = [], [], [], [], []
            for row, text in enumerate(batch.column(1).to_pylist()):
                ids = np.append(encode(text, json_path, ranks_path), np.uint32(end_id)).astype("<u4")
                for s in range(0, ids.size, window):
                    piece = ids[s : s + window]
                    at.append(row), start.append(s), length.append(piece.size), crc.append(zlib.crc32(piece.tobytes())), total.append(ids.size)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(pa.array(at, pa.int64())), *(pa.array(x, pa.int64()) for x in (start, length, crc, total))],
                ["id", "start", "length", "ids_crc32", "doc_tokens"],
            )
            release()

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(cut, f"id {kind}, start long, length long, ids_crc32 long, doc_tokens long")


def pack_documents(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, bins: int = BINS, depth: int = DEPTH, end_id: int = END_ID,
    json_path: str | None = None, ranks_path: str | None = None,
) -> DataFrame:
    """(id, start, length, ids_crc32, doc_tokens, sequence_id, offset): where each piece of each document's ids goes."""
    json_path, ranks_path = json_path or vocabulary(BPE_JSON), ranks_path or vocabulary(BPE_RANKS)
    if window % bins:
        raise ValueError("window must be a multiple of bins")
    pieces = tokenised_pieces(docs, id_col, text_col, json_path, ranks_path, window, end_id)
    # Buckets small enough for one task each, however many rows a bin holds.
    bucket = F.pmod(F.xxhash64("id", "start"), F.lit(4096)).cast("int")
    pieces = materialise(pieces.withColumns({"bin": F.ceil(F.col("length") * bins / window).cast("int"), "bucket": bucket}), "pieces")
    spark = docs.sparkSession
    counts = materialise(pieces.groupBy("bin", "bucket").agg(F.count("*").alias("n")), "piece-counts")  # 4096 * bins rows at most
    totals = {r[0]: r[1] for r in counts.groupBy("bin").agg(F.sum("n")).collect()}
    plan = packing_plan(np.array([totals.get(b, 0) for b in range(1, bins + 1)], np.int64), depth)
    # The plan has at most a few runs for each bin pattern used: thousands of rows, whatever the input.
    runs = spark.createDataFrame(plan, "bin int, rank_lo long, n_run long, sequence_lo long, slot int")
    before = counts.select("bin", "bucket", (F.sum("n").over(Window.partitionBy("bin").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))).alias("before"))
    ranked = pieces.join(before, ["bin", "bucket"]).withColumn(
        "rank", F.coalesce("before", F.lit(0)) + F.row_number().over(Window.partitionBy("bin", "bucket").orderBy("id", "start", "ids_crc32")) - 1
    )
    located = _locate(ranked, runs)
    offset = F.sum("length").over(Window.partitionBy("sequence_id").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1))
    return located.select(
        F.col("id").alias(id_col), "start", "length", "ids_crc32", "doc_tokens", "sequence_id",
        F.coalesce(offset, F.lit(0)).cast("long").alias("offset"),
    )


def _locate(ranked: DataFrame, runs: DataFrame) -> DataFrame:
    """Joins each piece to the run that holds its rank: per bin, the runs' first ranks are an ascending array."""
    per_bin = runs.groupBy("bin").agg(F.array_sort(F.collect_list(F.struct("rank_lo", "n_run", "sequence_lo", "slot"))).alias("runs"))
    hit = F.element_at(F.filter("runs", lambda r: (r["rank_lo"] <= F.col("rank")) & (F.col("rank") < r["rank_lo"] + r["n_run"])), 1)
    return ranked.join(F.broadcast(per_bin), "bin").withColumn("run", hit).select(
        "id", "start", "length", "ids_crc32", "doc_tokens", (F.col("run.sequence_lo") + F.col("rank") - F.col("run.rank_lo")).alias("sequence_id"),
        F.col("run.slot").alias("slot"),
    )


def unpack_ids(packed: DataFrame) -> DataFrame:
    """Per document: pieces, ids covered, and whether the pieces tile the document's ids without gap or overlap."""
    w = Window.partitionBy("doc_id").orderBy("start")
    nxt = F.coalesce(F.lead("start").over(w), F.col("doc_tokens"))
    return packed.withColumn("tiled", F.col("start") + F.col("length") == nxt).groupBy("doc_id").agg(
        F.count("*").alias("pieces"), F.sum("length").alias("ids"), F.bool_and("tiled").alias("tiled"),
    )
