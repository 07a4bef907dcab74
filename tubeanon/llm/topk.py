"""Exact top-k inner-product search over a bit-sliced index.

Components become integers; rows are grouped into blocks of at most BLOCK rows, and each dimension of a block is stored as bit
slices: bitmap j of dimension d holds bit j of (value - smallest value of d in the block) for all rows. A query adds weighted
slices with bitmap arithmetic: every bit of its weight contributes the dimension's slices shifted (a negative weight takes
the complement slices), and a carry-save adder reduces the columns to one bitmap for each bit of the score. To save work both
sides are coarsened first (low slices are left out, a proven error bound is kept). Selection walks the score's slices from the
most significant down; rows that can't be told from the k-th within the error bound are the boundary, and their scores are
computed exactly.

Queries and blocks meet as packed blocks (one row for each block): a task holds the index of one block and streams packed
queries past it, so an index is built once for each task that needs it. The k best rows of each query and block are all that
moves on.

Defined results: vectors that are null or hold null or non-finite components take no part; any finite component does. Shorter
vectors count as padded with zeros; components beyond 2^26 in size after scaling are searched by plain exact integers. A query's
own row is told by its place in the table, so rows that repeat an id are separate candidates and separate queries (each with its own
ranks under that id). Ties go to the smaller id, and among rows of one id to the one that stands first. A score beyond
64 bits is ranked exactly and returned as the nearest long. Rows without an id take no part; ids must cast to long; further
columns of any name are ignored; fewer than k candidates give fewer rows; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise

BLOCK, QUERY_BLOCK, COARSE = 16_384, 256, 2
_HUGE = 1 << 26


def slices_of(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """values (rows x dims) -> per dimension its least value, number of slices, and the slices (uint64 words, lowest bit first)."""
    low = values.min(0)
    shifted = (values - low).astype(np.uint64)
    widths = np.array([int(m).bit_length() for m in shifted.max(0)], np.int64)
    pad = -len(values) % 64
    found = []
    for d, w in enumerate(widths):
        bits = (shifted[:, d, None] >> np.arange(max(w, 1), dtype=np.uint64)) & np.uint64(1)
        packed = np.packbits(np.pad(bits.astype(np.uint8), ((0, pad), (0, 0))).T, axis=1, bitorder="little")
        found.append(np.ascontiguousarray(packed).view(np.uint64))
    return low, widths, found


def add_columns(columns: dict[int, list[np.ndarray]]) -> list[np.ndarray]:
    """Carry-save addition: bitmaps by bit position -> one bitmap for each position of their sum."""
    out, position = [], 0
    while columns:
        here = columns.pop(position, [])
        carry = columns.setdefault(position + 1, []) if here else None
        while len(here) >= 3:
            a, b, c = here.pop(), here.pop(), here.pop()
            half = a ^ b
            here.append(half ^ c)
            carry.append((a & b) | (half & c))
        if len(here) == 2:
            a, b = here
            here = [a ^ b]
            carry.append(a & b)
        out.append(here[0] if here else None)
        if carry is not None and not carry:
            columns.pop(position + 1, None)
        position += 1
    return out


def ones(bitmap: np.ndarray) -> int:
    return int(np.bitwise_count(bitmap).sum())


def numbers(slices: list[np.ndarray | None], rows: np.ndarray) -> np.ndarray:
    """The sums that the slices hold for the given rows."""
    word, bit = rows >> 6, (rows & 63).astype(np.uint64)
    value = np.zeros(rows.size, np.int64)
    for i, s in enumerate(slices):
        if s is not None:
            value |= ((s[word] >> bit) & np.uint64(1)).astype(np.int64) << i
    return value


def positions(bitmap: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(bitmap.view(np.uint8), bitorder="little"))


def at_least_kth(slices: list[np.ndarray | None], everyone: np.ndarray, k: int) -> tuple[np.ndarray, int]:
    """Rows that hold the k largest sums with all ties, and the k-th sum, by walking the slices from the most significant down."""
    sure, tied, kth = np.zeros_like(everyone), everyone, 0
    for i in range(len(slices) - 1, -1, -1):
        top = tied & slices[i] if slices[i] is not None else np.zeros_like(tied)
        if ones(sure) + ones(top) >= k:
            tied, kth = top, kth | (1 << i)
        else:
            sure, tied = sure | top, tied & ~top
    return sure | tied, kth


def at_least(slices: list[np.ndarray | None], everyone: np.ndarray, bound: int) -> np.ndarray:
    """Rows whose sum is at least bound."""
    if bound <= 0:
        return everyone
    if bound >> len(slices):
        return np.zeros_like(everyone)
    above, equal = np.zeros_like(everyone), everyone
    for i in range(len(slices) - 1, -1, -1):
        s = slices[i] if slices[i] is not None else np.zeros_like(everyone)
        if bound >> i & 1:
            equal = equal & s
        else:
            above, equal = above | (equal & s), equal & ~s
    return above | equal


class SlicedBlock:
    """The index of a block of rows."""

    def __init__(self, values: np.ndarray, coarse: int = COARSE):
        self.values, self.coarse = values, coarse
        self.low, self.widths, self.slices = slices_of(values)
        n = len(values)
        self.everyone = np.packbits(np.pad(np.ones(n, np.uint8), (0, -n % 64)), bitorder="little").view(np.uint64)

    def search(self, query: np.ndarray, k: int, ids: np.ndarray, rows: np.ndarray, own: int) -> list[tuple[int, int, int]]:
        """(id, row, score) of the k best rows, the own row aside."""
        n = len(self.values)
        taken = k + int(np.count_nonzero(rows == own))
        found = np.arange(n) if n <= 2 * taken else positions(self.candidates(query, taken))
        found = found[found < n]
        found = found[rows[found] != own]
        score = self.values[found] @ query
        order = np.lexsort((rows[found], ids[found], -score))[:k]
        return [(int(ids[found[i]]), int(rows[found[i]]), int(score[i])) for i in order]

    def candidates(self, query: np.ndarray, k: int) -> np.ndarray:
        """A bitmap that holds the k best rows with all their ties: the exact ones are within twice the error of the k-th sum."""
        columns, slack = {}, 0
        for d in np.flatnonzero(query):
            weight, width = abs(int(query[d])), int(self.widths[d])
            if not width:
                continue
            # Leaving out the low slices of the attribute, and the low bits of a weight, changes the sum by less than this.
            cut = min(self.coarse, width - 1)
            slack += weight * ((1 << cut) - 1)
            drop = min(self.coarse, max(weight.bit_length() - 1, 0))
            slack += (weight & ((1 << drop) - 1)) * (((1 << width) - 1) >> cut << cut)
            weight = weight >> drop << drop
            for j in range(cut, width):
                bits = self.slices[d][j] if query[d] > 0 else self.everyone & ~self.slices[d][j]
                for b in range(weight.bit_length()):
                    if weight >> b & 1:
                        columns.setdefault(b + j, []).append(bits)
        sums = add_columns(columns) if columns else []
        if not sums:
            return self.everyone
        _, kth = at_least_kth(sums, self.everyone, k)
        return at_least(sums, self.everyone, kth - slack)


_LONG = (-(1 << 63), (1 << 63) - 1)


def beyond_long(score: int) -> bytes | None:
    """None for a score that a long tells apart; else bytes that sort as the score does among those of its sign."""
    if _LONG[0] < score < _LONG[1]:
        return None
    size = -(-abs(score).bit_length() // 8)
    key = size.to_bytes(4, "big") + abs(score).to_bytes(size, "big")
    return key if score > 0 else bytes(255 - b for b in key)


def exact_search(values: np.ndarray, query: np.ndarray, k: int, ids: np.ndarray, rows: np.ndarray, own: int) -> list[tuple[int, int, int]]:
    """The same for values of any size, by Python's integers."""
    q = [int(x) for x in query]
    score = [sum(int(x) * y for x, y in zip(v, q)) for v in values]
    order = sorted((i for i in range(len(ids)) if rows[i] != own), key=lambda i: (-score[i], ids[i], rows[i]))[:k]
    return [(int(ids[i]), int(rows[i]), score[i]) for i in order]


_BLOCK = "block long, ids binary, rows binary, data binary, dims int"


def packed_blocks(rows: DataFrame, size: int, scale: int, name: str) -> DataFrame:
    """(block, ids, rows, data, dims): at most `size` rows packed into one, their components scaled and floored (whole doubles)."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, made, ids, places, vectors = TaskContext.get().partitionId(), 0, [], [], []

        def out():
            nonlocal made
            dims = max(map(len, vectors), default=0)
            data = np.zeros((len(vectors), dims))
            for i, v in enumerate(vectors):
                data[i, : len(v)] = v
            with np.errstate(over="ignore"):
                scaled = np.floor(data * scale)
            # Beyond the range of doubles after scaling: such values are whole, and kept unscaled under a mark.
            scaled = np.where(np.isinf(scaled), np.nan, scaled)
            whole = np.concatenate([scaled, data], axis=1) if np.isnan(scaled).any() else scaled
            batch = pa.RecordBatch.from_arrays(
                [
                    pa.array([part * (1 << 32) + made], pa.int64()),
                    *(pa.array([np.array(x, np.int64).tobytes()], pa.binary()) for x in (ids, places)), pa.array([whole.tobytes()], pa.binary()),
                    pa.array([dims], pa.int32()),
                ],
                ["block", "ids", "rows", "data", "dims"],
            )
            made += 1
            ids.clear(), places.clear(), vectors.clear()
            return batch

        for batch in batches:
            for i, r, v in zip(*(batch.column(j).to_pylist() for j in range(3))):
                ids.append(i), places.append(r), vectors.append(v)
                if len(ids) >= size:
                    yield out()
        if ids:
            yield out()

    return materialise(rows.mapInArrow(pack, _BLOCK), name)


def unpacked(r: dict, scale: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """ids, rows, and values: int64 where all are below 2^26 in size, else Python integers."""
    ids, places = np.frombuffer(r["ids"], np.int64), np.frombuffer(r["rows"], np.int64)
    data = np.frombuffer(r["data"], np.float64).reshape(ids.size, -1)
    dims = r["dims"]
    if data.shape[1] > dims:
        whole = [[int(x) * scale if np.isnan(y) else int(y) for x, y in zip(v[dims:], v[:dims])] for v in data]
        return ids, places, np.array(whole, object).reshape(ids.size, dims)
    if np.abs(data).max(initial=0) < _HUGE:
        return ids, places, data.astype(np.int64)
    return ids, places, np.array([[int(x) for x in v] for v in data], object).reshape(ids.size, dims)


def wider(values: np.ndarray, dims: int) -> np.ndarray:
    return np.pad(values, ((0, 0), (0, dims - values.shape[1]))) if dims > values.shape[1] else values


def top_k(
    vectors: DataFrame, asked: Column, k: int = 10, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = 1024, block: int = BLOCK,
    query_block: int = QUERY_BLOCK,
) -> DataFrame:
    """(query_id, rank, vec_id, score): for every row that `asked` selects, the k other rows with the highest integer inner
    products of floor(scale * component)."""
    x = F.col(vector_col).cast("array<double>")
    sound = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    good = vectors.where(F.col(id_col).isNotNull() & x.isNotNull() & sound)
    # Rows get their number once, in a written table: a row is itself by its number, not by its id.
    rows = materialise(
        good.select(F.col(id_col).cast("long").alias("id"), F.monotonically_increasing_id().alias("row"), x.alias("v"), F.coalesce(asked, F.lit(False)).alias("asked")),
        "vectors",
    )
    counts = rows.agg(F.count("*"), F.count_if("asked")).first()
    wanted = rows.where("asked").select("id", "row", "v")
    index = packed_blocks(rows.select("id", "row", "v").repartition(max(1, -(-counts[0] // block))), block, scale, "vector-blocks")
    queries = packed_blocks(wanted.repartition(max(1, -(-counts[1] // query_block))), query_block, scale, "query-blocks")
    n = max(1, int(vectors.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    # Fewer blocks than tasks: each block is held by several, which share the queries.
    lanes = max(1, min(n // max(1, -(-counts[0] // block)), -(-counts[1] // query_block)))
    held = index.withColumn("lane", F.explode(F.sequence(F.lit(0), F.lit(lanes - 1)))).withColumn("role", F.lit(0))
    # Only block numbers are paired here, a row for each pair of blocks; the packed queries then join by number.
    pairs = queries.select(F.col("block").alias("qb")).crossJoin(index.select("block"))
    met = pairs.join(queries.withColumnRenamed("block", "qb"), "qb").withColumn("lane", F.pmod(F.xxhash64("qb"), F.lit(lanes)).cast("int")).withColumn("role", F.lit(1))
    columns = ["block", "lane", "role", "ids", "rows", "data", "dims"]

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = rows = values = sliced = None
        for batch in batches:
            for r in (batch.slice(i, 1).to_pylist()[0] for i in range(batch.num_rows)):  # a packed block at a time
                q_ids, q_rows, asked_for = unpacked(r, scale)
                if r["role"] == 0:
                    ids, rows, values, sliced = q_ids, q_rows, asked_for, None
                    continue
                dims = max(values.shape[1], asked_for.shape[1])
                if dims > values.shape[1]:
                    values, sliced = wider(values, dims), None
                asked_for, found = wider(asked_for, dims), []
                small = values.dtype == np.int64 and asked_for.dtype == np.int64
                if small and sliced is None:
                    sliced = SlicedBlock(values)
                for own, row, query in zip(q_ids.tolist(), q_rows.tolist(), asked_for):
                    best = sliced.search(query, k, ids, rows, row) if small else exact_search(values, query, k, ids, rows, row)
                    found += [(own, row, i, p, min(max(s, _LONG[0]), _LONG[1]), beyond_long(s)) for i, p, s in best]
                cols = list(zip(*found)) if found else [()] * 6
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(cols, [pa.int64()] * 5 + [pa.binary()])],
                    ["query_id", "query_row", "vec_id", "row", "score", "beyond"],
                )

    dealt = held.select(columns).unionByName(met.select(columns)).repartition(n, "block", "lane").sortWithinPartitions("block", "lane", "role")
    best = dealt.mapInArrow(search, "query_id long, query_row long, vec_id long, row long, score long, beyond binary")
    ranked = best.withColumn("rank", F.row_number().over(Window.partitionBy("query_row").orderBy(F.desc("score"), F.desc("beyond"), "vec_id", "row")))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
