"""All pairs of a class, where cells don't part it: rows are dealt to blocks, each pair of blocks is a task of its own, and only what
a task finds leaves it. A row is sent once for each block of its class."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernel
from .clustering import matrix_of

#: Rows of a block, and the least number of blocks of a class of over SMALL rows, so that its pairs keep several tasks busy.
ROWS, LEAST, SMALL = 16_384, 6, 2_000
#: So many neighbours in its own block are searched for a row's set before all of them are.
AROUND = 64
#: A tile of pairs, which stays in a core's cache.
TILE = (128, 2048)
#: Objects of a block of spans, bytes of its running counts, and cells of a chunk of pairs.
SPAN_ROWS, SPAN_BYTES, SPAN_CELLS = 4_096, 32 << 20, 1 << 17


def by_blocks(rows: DataFrame, group: list[str], key: str, run: Callable[[tuple, pd.DataFrame, pd.DataFrame | None], pd.DataFrame], schema: str, block: int = ROWS) -> DataFrame:
    """run(group, left, right) for each pair of blocks of a group; right is None where a block meets itself."""
    n = rows.groupBy(*group).agg(F.count("*").alias("n_group"))
    parts = F.greatest(F.ceil(F.col("n_group") / F.lit(float(block))), F.when(F.col("n_group") > SMALL, LEAST).otherwise(1)).cast("int")
    dealt = rows.join(n, group) if group else rows.crossJoin(n)
    dealt = dealt.withColumn("parts", parts).withColumn("own", F.pmod(F.xxhash64(key), F.col("parts")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("n_group", "parts")
    dealt = dealt.withColumns({"b1": F.least("own", "other"), "b2": F.greatest("own", "other")}).drop("other")

    def pair(keys: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        a, b = (int(k) for k in keys[-2:])
        left = frame[frame["own"] == a].drop(columns=["own", "b1", "b2"])
        return run(keys[:-2], left, None if a == b else frame[frame["own"] == b].drop(columns=["own", "b1", "b2"]))

    # The join above leaves rows by group, which would do for the groups below: a whole class in one task.
    return dealt.repartition(*group, "b1", "b2").groupBy(*group, "b1", "b2").applyInPandas(pair, schema)


def gaps(A: np.ndarray, B: np.ndarray) -> np.ndarray:
    """Largest distance at any tick of rows of A and of B, pair by pair."""
    t = A.shape[1] // 2
    d = A - B
    d *= d
    return np.sqrt((d[:, :t] + d[:, t:]).max(1, initial=0.0))


def near_tiles(A: np.ndarray, B: np.ndarray, delta: float) -> Iterator[tuple[int, int, np.ndarray]]:
    """(i, j, hit): tiles of the matrix that says which rows are within delta at every tick. Single precision decides what is clear,
    double precision the rest."""
    if not len(A) or not len(B):
        return
    n_t, mid = A.shape[1] // 2, B.mean(0)
    top, d2 = max(np.abs(A - mid).max(initial=0), np.abs(B - mid).max(initial=0)) ** 2, delta * delta
    kind = np.float32 if 1e-5 * (top + d2) < 0.01 * d2 else np.float64
    slack = (1e-5 if kind is np.float32 else 1e-12) * (top + d2)
    a, b = (np.ascontiguousarray((M - mid).T, kind) for M in (A, B))
    for i in range(0, len(A), TILE[0]):
        for j in range(0, len(B), TILE[1]):
            p, q = a[:, i : i + TILE[0], None], b[:, None, j : j + TILE[1]]
            most = np.zeros((p.shape[1], q.shape[2]), kind)
            u, v = np.empty_like(most), np.empty_like(most)
            for t in range(n_t):
                np.subtract(p[t], q[t], out=u)
                np.subtract(p[n_t + t], q[n_t + t], out=v)
                u *= u
                v *= v
                u += v
                np.maximum(most, u, out=most)
                if t % 8 == 7 and most.min() > d2 + slack:
                    break
            hit = most <= d2 + slack
            r, c = np.nonzero(hit & (most >= d2 - slack))
            for s in range(0, len(r), 65_536):
                x, y = r[s : s + 65_536], c[s : s + 65_536]
                hit[x, y] = gaps(A[i + x], B[j + y]) <= delta
            yield i, j, hit


def near_pairs(vectors: DataFrame, delta: float, block: int = ROWS) -> DataFrame:
    """(a, b, maxd) of all pairs a < b of a class within delta of each other at every tick."""

    def run(group: tuple, left: pd.DataFrame, right: pd.DataFrame | None) -> pd.DataFrame:
        ids, A = matrix_of(left)
        others, B = (ids, A) if right is None else matrix_of(right)
        out = []
        for i, j, hit in near_tiles(A, B, delta):
            r, c = np.nonzero(hit)
            r, c = r + i, c + j
            if right is None:
                once = r < c
                r, c = r[once], c[once]
            for s in range(0, len(r), 65_536):
                x, y = r[s : s + 65_536], c[s : s + 65_536]
                out.append((np.minimum(ids[x], others[y]), np.maximum(ids[x], others[y]), gaps(A[x], B[y])))
        a, b, d = (np.concatenate(v) for v in zip(*out)) if out else (np.zeros(0, int), np.zeros(0, int), np.zeros(0))
        return pd.DataFrame({"a": a, "b": b, "maxd": d})

    return by_blocks(vectors.select("class_lo", "class_hi", "traj_id", "xs", "ys"), ["class_lo", "class_hi"], "traj_id", run, "a long, b long, maxd double", block)


class _Lists:
    """Of each row: the number of rows near it, and some of them, up to `most`."""

    def __init__(self, n: int, most: int):
        self.count, self.held, self.most, self.at = np.zeros(n, int), np.zeros(n, int), most, [[] for _ in range(n)]

    def add(self, first: int, hit: np.ndarray, other: int) -> None:
        self.count[first : first + len(hit)] += hit.sum(1)
        open_ = np.flatnonzero(self.held[first : first + len(hit)] < self.most)
        r, c = np.nonzero(hit[open_])
        ends = np.searchsorted(r, np.arange(len(open_) + 1))
        for x, s, e in zip((open_ + first).tolist(), ends[:-1].tolist(), ends[1:].tolist()):
            if e > s:
                self.at[x] += (c[s : min(e, s + self.most - int(self.held[x]))] + other).tolist()
                self.held[x] = len(self.at[x])


def has_clique(near: list[int], need: int, among: int) -> bool:
    """Whether `need` of the rows of the bit set `among` are all near each other; near holds each row's bit set."""
    if need == 0:
        return True
    while among.bit_count() >= need:
        u = max((i for i in range(among.bit_length()) if among >> i & 1), key=lambda i: (near[i] & among).bit_count())
        if has_clique(near, need - 1, among & near[u]):
            return True
        among &= ~(1 << u)
    return False


def in_clique(hit: np.ndarray, need: int) -> bool:
    """Whether `need` rows of a matrix of who is near whom are all near each other."""
    near = [int.from_bytes(row.tobytes(), "little") for row in np.packbits(hit, axis=1, bitorder="little")]
    return has_clique(near, need, (1 << len(hit)) - 1)


def clique_around(P: np.ndarray, need: int, delta: float) -> bool:
    """Whether `need` of the rows of P are within delta of each other."""
    hit = np.zeros((len(P), len(P)), bool)
    if len(P) <= 128:
        hit[:] = gaps(np.repeat(P, len(P), 0), np.tile(P, (len(P), 1))).reshape(len(P), len(P)) <= delta
    else:
        for i, j, tile in near_tiles(P, P, delta):
            hit[i : i + tile.shape[0], j : j + tile.shape[1]] = tile
    np.fill_diagonal(hit, False)
    return in_clique(hit, need)


def neighbours(vectors: DataFrame, delta: float, most: int, clique: int = 0, block: int = ROWS) -> DataFrame:
    """(traj_id, n, near, clique): how many others of the class are within delta at every tick, and some of their ids: all, if there are
    at most `most`. With clique = k, whether AROUND of them in its own block already hold a set of k with the row; false proves nothing."""

    def run(group: tuple, left: pd.DataFrame, right: pd.DataFrame | None) -> pd.DataFrame:
        ids, A = matrix_of(left)
        others, B = (ids, A) if right is None else matrix_of(right)
        rows, cols = _Lists(len(ids), most), _Lists(len(others), most)
        whole = np.zeros((len(ids), len(ids)), bool) if clique and right is None else None
        for i, j, hit in near_tiles(A, B, delta):
            if right is None:
                same = np.arange(max(i, j), min(i + hit.shape[0], j + hit.shape[1]))
                hit[same - i, same - j] = False
                if whole is not None:
                    whole[i : i + hit.shape[0], j : j + hit.shape[1]] = hit
            else:
                cols.add(j, hit.T, i)
            rows.add(i, hit, j)
        out = []
        for own, lists, far in ((ids, rows, others), (others, cols, ids))[: 1 if right is None else 2]:
            found = np.zeros(len(own), bool)
            for x in np.flatnonzero(lists.count >= clique - 1) if whole is not None else ():
                w = np.flatnonzero(whole[x])[:AROUND]
                found[x] = in_clique(whole[np.ix_(w, w)], clique - 1)
            out.append(pd.DataFrame({"traj_id": own, "n": lists.count, "near": [far[w] for w in lists.at], "clique": found}))
        return pd.concat(out)

    rows = vectors.select("class_lo", "class_hi", "traj_id", "xs", "ys")
    seen = by_blocks(rows, ["class_lo", "class_hi"], "traj_id", run, "traj_id long, n long, near array<long>, clique boolean", block)
    return seen.groupBy("traj_id").agg(F.sum("n").alias("n"), F.flatten(F.collect_list("near")).alias("near"), F.max("clique").alias("clique"))


def _least(d: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k least by (d, id)."""
    return np.lexsort((ids, d))[:k]


def nearest(vectors: DataFrame, k: int, block: int = ROWS) -> DataFrame:
    """(traj_id, nn, d, rank): the k nearest others of each trajectory in its class, ties by id. A matrix product finds who may be
    among them, distances are then computed in the order of ticks."""

    def exact(a: np.ndarray, B: np.ndarray) -> np.ndarray:
        d, t = (B - a) ** 2, B.shape[1] // 2
        return np.sqrt(np.cumsum(d[:, :t], 1)[:, -1] + np.cumsum(d[:, t:], 1)[:, -1])

    def search(ids: np.ndarray, A: np.ndarray, others: np.ndarray, B: np.ndarray) -> list[tuple]:
        out, mid = [], B.mean(0)
        # Of equal rows only the k + 1 with the least ids can be among anybody's k nearest.
        _, same = np.unique(B, axis=0, return_inverse=True)
        order = np.lexsort((others, same.ravel()))
        s = same.ravel()[order]
        keep = np.sort(order[np.arange(len(s)) - np.searchsorted(s, s) <= k])
        others, B = others[keep], B[keep]
        a, b = A - mid, B - mid
        sa, sb = np.einsum("ij,ij->i", a, a), np.einsum("ij,ij->i", b, b)
        slack = 1e-11 * (sa.max(initial=0) + sb.max(initial=0))
        for i in range(0, len(A), 256):
            d2 = sa[i : i + 256, None] + sb - 2 * (a[i : i + 256] @ b.T)
            d2[ids[i : i + 256, None] == others] = np.inf
            n = min(k, d2.shape[1])
            most = np.partition(d2, n - 1, axis=1)[:, n - 1]
            r, c = np.nonzero(d2 <= (most + slack)[:, None])
            ends = np.searchsorted(r, np.arange(len(most) + 1))
            for x in range(len(most)):
                may = c[ends[x] : ends[x + 1]]
                may = may[others[may] != ids[i + x]]
                d = exact(A[i + x], B[may])
                best = _least(d, others[may], k)
                out += zip([int(ids[i + x])] * len(best), others[may[best]].tolist(), d[best].tolist())
        return out

    def run(group: tuple, left: pd.DataFrame, right: pd.DataFrame | None) -> pd.DataFrame:
        ids, A = matrix_of(left)
        if right is None:
            out = search(ids, A, ids, A)
        elif not len(left) or not len(right):
            out = []
        else:
            others, B = matrix_of(right)
            out = search(ids, A, others, B) + search(others, B, ids, A)
        return pd.DataFrame(out, columns=["traj_id", "nn", "d"]).astype({"traj_id": "int64", "nn": "int64", "d": "float64"})

    rows = vectors.select("class_lo", "class_hi", "traj_id", "xs", "ys")
    found = by_blocks(rows, ["class_lo", "class_hi"], "traj_id", run, "traj_id long, nn long, d double", block)
    rank = F.row_number().over(Window.partitionBy("traj_id").orderBy("d", "nn"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k)


def near_pairs_of(vectors: DataFrame, asked: DataFrame, delta: float, block: int = ROWS) -> DataFrame:
    """(a, b) of every pair within delta at every tick whose a is one of the asked ids."""

    def run(group: tuple, left: pd.DataFrame, right: pd.DataFrame | None) -> pd.DataFrame:
        out = [(np.zeros(0, int), np.zeros(0, int))]
        sides = [(left, left)] if right is None else [(left, right), (right, left)]
        for one, two in sides:
            one = one[one["asked"]]
            if len(one):
                (ids, A), (others, B) = matrix_of(one), matrix_of(two)
                for i, j, hit in near_tiles(A, B, delta):
                    r, c = np.nonzero(hit)
                    a, b = ids[r + i], others[c + j]
                    out.append((a[a != b], b[a != b]))
        a, b = (np.concatenate(v) for v in zip(*out))
        return pd.DataFrame({"a": a, "b": b})

    rows = vectors.select("class_lo", "class_hi", "traj_id", "xs", "ys").join(asked.select("traj_id", F.lit(True).alias("asked")), "traj_id", "left")
    return by_blocks(rows.na.fill(False, ["asked"]), ["class_lo", "class_hi"], "traj_id", run, "a long, b long", block)


def edits(traces: DataFrame, eps: float, block: int = ROWS) -> DataFrame:
    """(a, b, edr) of all pairs a < b of (traj_id, xs, ys): edit distances of sequences of any lengths, a row of a block at a time."""
    kind = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("edr", pa.int64())])
    cut = traces.select("traj_id", "xs", "ys", F.lit(0).alias("whole"))
    n = cut.agg(F.count("*").alias("n"))
    # Rows are sent to every pair of blocks, and what a row finds leaves at once: no task holds its pairs.
    parts = F.greatest(F.ceil(F.col("n") / F.lit(float(block))), F.when(F.col("n") > SMALL, LEAST).otherwise(1)).cast("int")
    dealt = cut.crossJoin(n).withColumn("parts", parts).withColumn("own", F.pmod(F.xxhash64("traj_id"), F.col("parts")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    dealt = dealt.select("traj_id", "xs", "ys", "own", F.least("own", "other").alias("b1"), F.greatest("own", "other").alias("b2"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frame = pa.Table.from_batches(list(batches)).to_pandas().sort_values("traj_id", kind="stable")
        a, b = int(frame["b1"].iloc[0]), int(frame["b2"].iloc[0])
        left, right = frame[frame["own"] == a], frame[frame["own"] == b]
        of = lambda f: [np.stack([x, y], 1) for x, y in zip(f["xs"], f["ys"])]
        ids, others, groups = left["traj_id"].to_numpy(), right["traj_id"].to_numpy(), kernel.padded(of(right))
        for i, trace in zip(ids, of(left)):
            d = kernel.edit_row(trace, groups, len(others), eps)
            one = others > i if a == b else np.ones(len(others), bool)
            x, y = np.full(one.sum(), i), others[one]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y)), pa.array(d[one])], schema=kind)

    return dealt.repartition("b1", "b2").groupBy("b1", "b2").applyInArrow(run, "a long, b long, edr long")


def _of_each(lists: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Values of a column of lists, and how many each row has."""
    return pc.list_flatten(lists).to_numpy(), pc.list_value_length(lists).to_numpy()


def _running(values: np.ndarray, n: np.ndarray, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """(levels, counts): counts[p, j] of the values of object j are among the p least levels."""
    levels, at = np.unique(values, return_inverse=True)
    counts = np.zeros((len(levels) + 1, len(n)), kind)
    np.add.at(counts, (at + 1, np.repeat(np.arange(len(n)), n)), 1)
    return levels, np.cumsum(counts, axis=0, dtype=kind, out=counts)


def overlap_tiles(left: pa.Table, right: pa.Table, room: int = SPAN_BYTES, cells: int = SPAN_CELLS) -> Iterator[tuple[int, int, np.ndarray]]:
    """(i, j, n): tiles of the matrix of how many spans of rows of left (los, his) and of right overlap. Of the spans of another, those
    that begin by the end of a span overlap it, less those that end before its beginning; both are read from running counts."""
    if not left.num_rows or not right.num_rows:
        return
    (lo, n), (hi, _) = _of_each(left["los"]), _of_each(left["his"])
    ends = np.concatenate([[0], np.cumsum(n)])
    most = int(n.max()) * int(pc.max(pc.list_value_length(right["los"])).as_py())
    kind = np.int16 if most < 1 << 15 else np.int64
    j = 0
    while j < right.num_rows:
        wide = right.num_rows - j
        while True:
            part = right.slice(j, wide)
            (begins, m), (stops, _) = _of_each(part["los"]), _of_each(part["his"])
            if wide == 1 or (len(np.unique(begins)) + len(np.unique(stops))) * wide * np.dtype(kind).itemsize <= room:
                break
            wide = (wide + 1) // 2
        (first, began), (last, ended) = _running(begins, m, kind), _running(stops, m, kind)
        p, q = np.searchsorted(first, hi, "right"), np.searchsorted(last, lo, "left")
        i = 0
        while i < len(n):
            # As many rows as their spans and the width allow, one at least.
            k = max(i + 1, int(np.searchsorted(ends, ends[i] + max(8 * cells // wide, 1), "right")) - 1)
            k = min(k, i + max(cells // wide, 1), len(n))
            s, e = ends[i], ends[k]
            yield i, j, np.add.reduceat(began[p[s:e]] - ended[q[s:e]], ends[i:k] - s, axis=0, dtype=kind)
            i = k
        j += wide


def overlaps(spans: DataFrame, block: int = SPAN_ROWS, room: int = SPAN_BYTES, cells: int = SPAN_CELLS) -> DataFrame:
    """(a, b, n) of all pairs a < b of objects whose spans (traj_id, lo, hi; ends included) overlap n > 0 times. A pair is made and
    counted in one task, which sends it off at once: no matches are shuffled or held."""
    from ..plans.pipeline import store

    known = spans.where("traj_id IS NOT NULL AND lo IS NOT NULL AND hi IS NOT NULL")
    held = store(known.groupBy("traj_id").agg(F.collect_list("lo").alias("los"), F.collect_list("hi").alias("his")), "spans")
    # Driver round trip: one number, from which the blocks follow.
    n = held.count()
    parts = max(-(-n // block), LEAST if n > SMALL else 1)
    dealt = held.withColumn("own", F.pmod(F.xxhash64("traj_id"), F.lit(parts)).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    dealt = dealt.select("traj_id", "los", "his", "own", F.least("own", "other").alias("b1"), F.greatest("own", "other").alias("b2"))
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("n", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches)).sort_by("traj_id")
        one, two = table["b1"][0].as_py(), table["b2"][0].as_py()
        left, right = table.filter(pc.equal(table["own"], one)), table.filter(pc.equal(table["own"], two))
        ids, others = left["traj_id"].to_numpy(), right["traj_id"].to_numpy()
        for i, j, found in overlap_tiles(left, right, room, cells):
            x, y = ids[i : i + found.shape[0]], others[j : j + found.shape[1]]
            some = found > 0
            if one == two:
                some &= x[:, None] < y
            r, c = np.nonzero(some)
            x, y = x[r], y[c]
            if one != two:
                x, y = np.minimum(x, y), np.maximum(x, y)
            yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y), pa.array(found[r, c].astype(np.int64))], schema=schema)

    # As many partitions as pairs of blocks: few bytes come in, so that a plan by bytes would put all of them into a few tasks.
    tasks = min(parts * (parts + 1) // 2, 8_192)
    return dealt.repartition(tasks, "b1", "b2").groupBy("b1", "b2").applyInArrow(run, "a long, b long, n long")
