"""Clustering kernels on one class of vectors (rows sorted by id). Ties always go to the smallest id, sums run in the order of
ticks, so results don't depend on how rows arrived."""

from __future__ import annotations

import heapq
from collections import OrderedDict
from dataclasses import dataclass

import numpy as np

#: Bytes of distance rows that a kernel keeps between passes.
ROW_CACHE_BYTES = 256 << 20
BLOCK_ROWS = 4096


@dataclass
class Assignment:
    """cluster: index of the pivot of each row's cluster, -1 for trash; role: pivot, member, attached or outlier. tried counts the
    pivots that were looked at, rows the rows of distances computed, both over all passes."""

    cluster: np.ndarray
    role: list[str]
    dist: np.ndarray
    radius: float
    passes: int
    tried: int = 0
    rows: int = 0


class Distances:
    """Distance rows on demand, the most recently used ones kept within a budget."""

    def __init__(self, X: np.ndarray, budget: int = ROW_CACHE_BYTES):
        self.X, self.rows, self.computed = X, OrderedDict(), 0
        self.room = max(1, budget // max(1, 8 * len(X)))

    def to(self, point: np.ndarray) -> np.ndarray:
        """Distances of all rows from a point, a block of rows at a time, so that no copy of the class is made."""
        out = np.empty(len(self.X))
        for s in range(0, len(self.X), BLOCK_ROWS):
            d = self.X[s : s + BLOCK_ROWS] - point
            out[s : s + BLOCK_ROWS] = np.einsum("ij,ij->i", d, d)
        return np.sqrt(out, out=out)

    def centre(self) -> np.ndarray:
        """Distances of all rows from their mean."""
        return self.to(self.X.mean(0))

    def forget(self) -> None:
        """Counts rows from none again; what is kept of them stays."""
        self.computed = 0

    def row(self, i: int) -> np.ndarray:
        found = self.rows.get(i)
        if found is None:
            found = self.rows[i] = self.to(self.X[i])
            self.computed += 1
            if len(self.rows) > self.room:
                self.rows.popitem(last=False)
        else:
            self.rows.move_to_end(i)
        return found

    def nearest(self, block: int = 512) -> np.ndarray:
        """A lower bound, tight up to rounding, of each row's distance to its nearest other row."""
        X, n = self.X, len(self.X)
        sq, out = np.einsum("ij,ij->i", X, X), np.full(n, np.inf)
        slack = 1e-9 * (sq.max(initial=0) + 1e-300)
        for s in range(0, n, block):
            d2 = sq[s : s + block, None] + sq[None, :] - 2 * X[s : s + block] @ X.T
            d2[np.arange(d2.shape[0]), np.arange(s, s + d2.shape[0])] = np.inf
            out[s : s + block] = np.sqrt(np.maximum(d2.min(1, initial=np.inf) - slack, 0))
        return out

    def farthest(self, p: int, active: np.ndarray) -> int:
        """The active row farthest from row p, ties by id."""
        return int(np.argmax(np.where(active, self.row(p), -1.0)))

    def closest(self, p: int, free: np.ndarray, k: int, radius: float) -> tuple[np.ndarray, np.ndarray] | None:
        """The k-1 free rows nearest to row p, ties by id, and their distances; None if there are fewer, or one is beyond the radius."""
        row = self.row(p)
        chosen = _members(row, p, free, k)
        return None if chosen is None or not row[chosen].max(initial=0.0) <= radius else (chosen, row[chosen])

    def attached(self, left: np.ndarray, pivots: list[int], radius: float) -> tuple[list[int], list[float]]:
        """Each left row's nearest pivot and its distance, ties by id. Pivots outside, so that each row of distances is needed once; a
        later pivot has to be strictly nearer."""
        best, least = np.full(left.size, -1), np.full(left.size, np.inf)
        few = np.isinf(radius) and left.size < len(pivots)  # without a cap fewer than k are left: their own rows are enough
        of = np.stack([self.row(i) for i in left.tolist()]) if few and left.size else None
        for p in pivots if left.size else ():
            d = self.row(p)[left] if of is None else of[:, p]
            near = d < least
            best[near], least[near] = p, d[near]
        return best.tolist(), least.tolist()


#: Bytes of levels that a kernel keeps: one for each pair of rows.
LEVEL_BYTES = 400 << 20


class Products(Distances):
    """The same decisions from products in single precision: they say which rows may be nearest or farthest, and the distances of
    those decide. Each row of squares is kept as 256 levels between its least and greatest where there is room for all pairs."""

    def __init__(self, X: np.ndarray, budget: int = ROW_CACHE_BYTES, levels: int | None = None):
        super().__init__(X, budget)
        n, m = X.shape
        self.room, self.looked = 2 * self.room, np.zeros(n, bool)
        mean, self.scale = X.mean(0), 0.0
        blocks = range(0, n, BLOCK_ROWS)
        for s in blocks:
            self.scale = max(self.scale, float(np.abs(X[s : s + BLOCK_ROWS] - mean).max(initial=0.0)))
        self.scale = self.scale or 1.0
        self.Y = np.empty((n, m), np.float32)
        for s in blocks:
            self.Y[s : s + BLOCK_ROWS] = (X[s : s + BLOCK_ROWS] - mean) / self.scale
        self.sq = np.einsum("ij,ij->i", self.Y, self.Y)
        # What a square may be off: by rounding of coordinates, products, sums, and the mean's subtraction.
        top, lost = float(self.sq.max(initial=0.0)), 4 * np.finfo(float).eps * float(np.abs(X).max(initial=0.0)) / self.scale
        self.off = 1.25 * (2.0**-24 * (2 * m + 32) * top + 8 * lost * np.sqrt(m * top) + 4 * m * lost * lost)
        self.levels = self.least = None
        if n * n <= (LEVEL_BYTES if levels is None else levels):
            self.levels, self.base, self.step = np.empty((n, n), np.uint8), np.zeros(n), np.ones(n)
        self._squares_of_all()

    def _squares_of_all(self, block: int = 512) -> None:
        """The least square of each row to another, and the levels."""
        n, self.least = len(self.Y), np.full(len(self.Y), np.inf)
        for s in range(0, n, block):
            a = self.Y[s : s + block] @ self.Y.T
            a *= -2
            a += self.sq
            a += self.sq[s : s + block, None]
            own = np.arange(len(a)), np.arange(s, s + len(a))
            a[own] = np.inf
            self.least[s : s + block] = a.min(1, initial=np.inf)
            if self.levels is not None:
                a[own] = 0
                lo, hi = np.minimum(self.least[s : s + block], a.max(1)), a.max(1)
                step = np.where(hi > lo, (hi - lo) / 255.9, 1.0)
                a -= lo[:, None].astype(np.float32)
                a *= (1 / step)[:, None].astype(np.float32)
                self.levels[s : s + block] = np.clip(a, 0, 255, out=a)
                self.base[s : s + block], self.step[s : s + block] = lo, step

    def nearest(self, block: int = 0) -> np.ndarray:
        return np.sqrt(np.maximum(self.least - self.off, 0)) * (self.scale * (1 - 1e-9))

    def forget(self) -> None:
        self.computed, self.looked[:] = 0, False

    def _near(self, p: int) -> tuple[np.ndarray, float, float, float]:
        """Row p's squares to all rows up to rounding: (values, slack, base, step); a square is base + value * step. Of two rows whose
        values are further apart than the slack, the one with the smaller value is nearer."""
        if not self.looked[p]:
            self.looked[p], self.computed = True, self.computed + 1
        if self.levels is not None:
            return self.levels[p], int(np.ceil(2 * self.off / self.step[p] + 0.05)), self.base[p], self.step[p]
        found = self.rows.get(p)
        if found is None:
            found = self.Y @ self.Y[p]
            found *= -2
            found += self.sq
            found += self.sq[p]
            self.rows[p] = found
            if len(self.rows) > self.room:
                self.rows.popitem(last=False)
        else:
            self.rows.move_to_end(p)
        return found, 2 * self.off, 0.0, 1.0

    def _beyond(self, square: float, radius: float) -> bool:
        return np.sqrt(max(square - self.off, 0.0)) * (self.scale * (1 - 1e-9)) > radius

    def _exact(self, rows: np.ndarray, p: int) -> np.ndarray:
        out = np.empty(len(rows))
        for s in range(0, len(rows), BLOCK_ROWS):
            d = self.X[rows[s : s + BLOCK_ROWS]] - self.X[p]
            out[s : s + BLOCK_ROWS] = np.einsum("ij,ij->i", d, d)
        return np.sqrt(out, out=out)

    def farthest(self, p: int, active: np.ndarray) -> int:
        values, slack, _, _ = self._near(p)
        pool = np.flatnonzero(active)
        v = values[pool]
        may = pool[v >= max(v.max().item() - slack, 0) if self.levels is not None else v >= v.max() - slack]
        return int(may[0] if len(may) == 1 else may[np.argmax(self._exact(may, p))])

    def closest(self, p: int, free: np.ndarray, k: int, radius: float) -> tuple[np.ndarray, np.ndarray] | None:
        values, slack, base, step = self._near(p)
        pool = np.flatnonzero(free)
        pool = pool[pool != p]
        if pool.size < k - 1:
            return None
        if k == 1:
            return pool[:0], np.zeros(0)
        v = values[pool]
        kth = (v.min() if k == 2 else np.partition(v, k - 2)[k - 2]).item()
        if self._beyond(base + (kth - 0.05) * step if self.levels is not None else kth, radius):
            return None
        pool = pool[v <= min(kth + slack, 255) if self.levels is not None else v <= kth + slack]
        d = self._exact(pool, p)
        order = np.argsort(d, kind="stable")[: k - 1]
        return (pool[order], d[order]) if d[order].max() <= radius else None

    def attached(self, left: np.ndarray, pivots: list[int], radius: float) -> tuple[list[int], list[float]]:
        at, best, least = np.array(pivots), [-1] * left.size, [np.inf] * left.size
        of = self.Y[at]
        step = max(1, (1 << 22) // len(at))
        for s in range(0, left.size, step):
            part = left[s : s + step]
            squares = self.sq[part, None] + self.sq[at] - 2 * (self.Y[part] @ of.T)
            for j, (i, row) in enumerate(zip(part.tolist(), squares), s):
                low = row.min()
                if not self._beyond(float(low), radius):
                    may = at[row <= low + 2 * self.off]
                    d = self._exact(may, i)
                    best[j], least[j] = int(may[np.argmin(d)]), float(d.min())
        return best, least


def distances(X: np.ndarray) -> Distances:
    """Products, where they say anything."""
    with np.errstate(over="ignore", invalid="ignore"):
        finite = bool(np.isfinite(X).all()) and float(np.abs(X).max(initial=0.0)) < 1e150
    return Products(X) if finite and X.shape[1] else Distances(X)


def _members(row: np.ndarray, pivot: int, free: np.ndarray, k: int) -> np.ndarray | None:
    """The k-1 free rows nearest to the pivot, ties by id; None if there are fewer."""
    pool = np.flatnonzero(free)
    pool = pool[pool != pivot]
    if pool.size < k - 1:
        return None
    if k == 1:
        return pool[:0]
    d = row[pool]
    if pool.size > 4 * k:
        near = pool[d <= np.partition(d, k - 2)[k - 2]]
        pool, d = near, row[near]
    return pool[np.argsort(d, kind="stable")[: k - 1]]


def one_pass(D: Distances, k: int, radius: float, first: int | None = None, far_rule: str = "last") -> Assignment:
    """One greedy sweep under a cap: pivots far apart, each with its k-1 nearest unclustered rows; then leftovers attach.

    A pivot whose cluster doesn't fit is only deactivated: it may still join another cluster. far_rule 'last' measures from
    the last candidate, accepted or not; 'all' from the nearest of all candidates so far.
    """
    n = len(D.X)
    active, free = np.ones(n, bool), np.ones(n, bool)
    cluster, dist, role = np.full(n, -1), np.full(n, np.nan), ["outlier"] * n
    pivots, tried, far, last = [], 0, D.centre() if first is None else None, -1
    while active.any():
        if tried == 0:
            p = first if far is None else int(np.argmax(np.where(active, far, -1.0)))
        else:
            p = D.farthest(last, active) if far_rule == "last" else int(np.argmax(np.where(active, far, -1.0)))
        tried, last = tried + 1, p
        if far_rule != "last":
            far = D.row(p) if far is None or tried == 1 else np.minimum(far, D.row(p))
        found = D.closest(p, free, k, radius) if free[p] else None
        active[p] = False
        if found is not None:
            chosen, d = found
            cluster[chosen], dist[chosen], cluster[p], dist[p] = p, d, p, 0.0
            for i in chosen:
                role[i] = "member"
            role[p] = "pivot"
            active[chosen], free[chosen], free[p] = False, False, False
            pivots.append(p)
    if pivots:
        left = np.flatnonzero(free)
        for i, p, d in zip(left.tolist(), *D.attached(left, sorted(pivots), radius)):
            if p >= 0 and d <= radius:
                cluster[i], dist[i], role[i] = p, d, "attached"
    return Assignment(cluster, role, dist, radius, 1, tried, D.computed)


def capped_greedy(X: np.ndarray, k: int, quota: int, r0: float, relax: float = 1.5, skip: bool = True, most_passes: int = 10_000, D: Distances | None = None) -> Assignment:
    """Sweeps with a growing cap until at most quota rows are trash. passes counts skipped caps as well.

    A row whose nearest other row is beyond the cap can be neither pivot nor member (k >= 2), so it is trash: while more than
    quota rows are so, the pass can't succeed and is left out without a change of the result. D: distances of X that are there.
    """
    if k < 2 or r0 < 0 or relax <= 1:
        raise ValueError("k >= 2, r0 >= 0 and relax > 1 are needed")
    return grown(distances(X) if D is None else D, k, quota, r0, relax, skip, most_passes)


def grown(D, k: int, quota: int, r0: float, relax: float, skip: bool, most_passes: int = 10_000) -> Assignment:
    """The same over any kind of distances."""
    n, radius, passes, tried = len(D.X), float(r0), 0, 0
    if radius == 0:
        radius = 1e-12
    nearest = np.sort(D.nearest()) if skip and n > 1 else np.zeros(n)
    while passes < most_passes:
        passes += 1
        lonely = len(nearest) - int(np.searchsorted(nearest, radius, side="right"))
        if lonely <= quota:
            found = one_pass(D, k, radius)
            tried += found.tried
            if int((found.cluster < 0).sum()) <= quota:
                found.passes, found.tried = passes, tried
                return found
        radius *= relax
    raise RuntimeError("no cap met the quota")


class EditDistances(Distances):
    """Edit distances on real sequences of any lengths in the place of plain ones; the mean's place is taken by the sequence that has
    the least summed distance to the others."""

    def __init__(self, sequences: list[np.ndarray], eps: float, budget: int = ROW_CACHE_BYTES):
        self.X, self.eps, self.rows, self.computed = sequences, eps, OrderedDict(), 0
        # No distance is more than the longest length: rows are kept as small whole numbers.
        self.small = np.uint16 if max(map(len, sequences), default=0) < 1 << 16 else np.int64
        self.room, self.padded = max(1, budget // max(1, np.dtype(self.small).itemsize * len(sequences))), padded(sequences)
        self.sums = None

    def to(self, point: np.ndarray) -> np.ndarray:
        return edit_row(point, self.padded, len(self.X), self.eps).astype(self.small)

    def row(self, i: int) -> np.ndarray:
        return super().row(i).astype(float)

    def _look_at_all(self) -> None:
        """Each sequence's summed distance and that to its nearest other: once for all passes."""
        if self.sums is None:
            self.sums, self.least = np.zeros(len(self.X)), np.full(len(self.X), np.inf)
            for i in range(len(self.X)):
                d = self.row(i)
                self.sums[i], d[i] = d.sum(), np.inf
                self.least[i] = d.min()

    def centre(self) -> np.ndarray:
        self._look_at_all()
        return self.row(int(np.argmin(self.sums)))

    def nearest(self, block: int = 0) -> np.ndarray:
        self._look_at_all()
        return self.least


def greedy_plain(X: np.ndarray, k: int, first: int = 0, far_rule: str = "last") -> Assignment:
    """The sweep without cap and trash: leftovers join their nearest pivot."""
    return one_pass(Distances(X), k, np.inf, first, far_rule)


def random_groups(X: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Groups of exactly k in random order, the rest joins the last."""
    order = np.random.default_rng(seed).permutation(len(X))
    group = np.minimum(np.arange(len(X)) // k, max(len(X) // k - 1, 0))
    out = np.empty(len(X), int)
    out[order] = group
    return out


def k_member(X: np.ndarray, k: int) -> np.ndarray:
    """Groups grown one row at a time by least added distance to the group's mean, starts far apart; the rest by nearest mean.

    Products with the rows that are left find who may be nearest or farthest; where rounding leaves several, distances decide.
    """
    n, out, means = len(X), np.full(len(X), -1), []
    if n < max(k, 1):
        return np.zeros(n, int)
    rows, Y, sq, gone = np.arange(n), X, np.einsum("ij,ij->i", X, X), np.zeros(n)
    top, unsure, left = sq.max(), 8 * np.finfo(float).eps * (X.shape[1] + 8), n

    def squares(p: np.ndarray) -> tuple[np.ndarray, float]:
        own = float(p @ p)
        d2 = Y @ p
        d2 *= -2
        d2 += sq
        d2 += own
        return d2, unsure * (top + own)

    def best(d2: np.ndarray, slack: float, p: np.ndarray, far: bool) -> int:
        may = np.flatnonzero(d2 >= d2.max() - slack if far else d2 <= d2.min() + slack)
        if len(may) == 1:
            return int(may[0])
        may = may if len(may) else np.flatnonzero(gone == 0)
        d = Distances(Y[may]).to(p)
        return int(may[np.argmax(d) if far else np.argmin(d)])

    at = int(np.argmax(Distances(X).to(X.mean(0))))
    while left >= k:
        mean, g, start = X[at].copy(), len(means), X[at]
        i = int(np.searchsorted(rows, at))
        out[at], gone[i] = g, np.inf
        from_start = squares(start)
        for size in range(1, k):
            d2, slack = from_start if size == 1 else squares(mean)
            i = best(d2 + gone, slack, mean, False)
            out[rows[i]], gone[i] = g, np.inf
            mean = (mean * size + Y[i]) / (size + 1)
        means.append(mean)
        left -= k
        if left >= k:
            at = int(rows[best(from_start[0] - gone, from_start[1], start, True)])
        if left < 0.8 * len(rows):
            keep = gone == 0
            rows, Y, sq, gone = rows[keep], Y[keep], sq[keep], gone[keep]
    for i in np.flatnonzero(out < 0):
        out[i] = int(np.argmin([((X[i] - m) ** 2).sum() for m in means]))
    return out


#: So many centres of a row are looked at before the others are.
SHORT = 32


def _square_distances(A: np.ndarray, B: np.ndarray) -> np.ndarray:
    return np.maximum(np.einsum("ij,ij->i", A, A)[:, None] + np.einsum("ij,ij->i", B, B) - 2 * A @ B.T, 0)


def _surest_first(X: np.ndarray, centres: np.ndarray, k: int) -> np.ndarray:
    """Pairs of a row and a centre in order of distance, each taken if the row has none and the centre under k; -1: no centre had room.

    A row brings its next nearest centre only when the one before is full, so that no matrix of all distances is held.
    """
    n, m = len(X), len(centres)
    room, new = np.full(m, k), np.full(n, -1)

    def nearest(rows: np.ndarray, of: np.ndarray) -> list[list[tuple[float, int]]]:
        d, out = _square_distances(X[rows], centres[of]), []
        last = np.partition(d, min(SHORT, len(of)) - 1, axis=1)[:, min(SHORT, len(of)) - 1]
        for row, most in zip(d, last):
            c = np.flatnonzero(row <= most)
            c = c[np.argsort(row[c], kind="stable")][::-1]
            out.append(list(zip(row[c].tolist(), of[c].tolist())))
        return out

    near = [x for s in range(0, n, 256) for x in nearest(np.arange(s, min(s + 256, n)), np.arange(m))]
    heap = [(*near[i].pop(), i) for i in range(n)]
    heap = [(d, i * m + c) for d, c, i in heap]
    heapq.heapify(heap)
    while heap:
        i, c = divmod(heapq.heappop(heap)[1], m)
        if room[c] > 0:
            new[i], room[c] = c, room[c] - 1
            continue
        while near[i] and room[near[i][-1][1]] == 0:
            near[i].pop()
        if not near[i]:
            of = np.flatnonzero(room > 0)
            if not len(of):
                continue
            near[i] = nearest(np.array([i]), of)[0]
        d, c = near[i].pop()
        heapq.heappush(heap, (d, i * m + c))
    return new


def balanced_kmeans(X: np.ndarray, k: int, rounds: int = 10) -> np.ndarray:
    """k-means with sizes from k up to 2k-1: in each round rows take the nearest centre with room, the surest choice first."""
    n = len(X)
    m = max(n // k, 1)
    centres = X[np.linspace(0, n - 1, m).astype(int)].copy()
    out = np.zeros(n, int)
    for _ in range(rounds):
        new = _surest_first(X, centres, k)
        size = np.bincount(new[new >= 0], minlength=m)
        for i in np.flatnonzero(new < 0):  # fewer than k are left over
            open_ = np.flatnonzero(size < 2 * k - 1) if (size < 2 * k - 1).any() else np.arange(m)
            c = int(open_[np.argmin(_square_distances(X[i : i + 1], centres[open_])[0])])
            new[i], size[c] = c, size[c] + 1
        if (new == out).all():
            break
        out = new
        centres = np.stack([X[out == c].mean(0) for c in range(m)])
    return out


def bisecting(X: np.ndarray, k: int) -> np.ndarray:
    """Splits at the median along the longest principal axis while both halves keep k rows."""
    out, todo, label = np.zeros(len(X), int), [np.arange(len(X))], 0
    while todo:
        rows = todo.pop()
        if len(rows) < 2 * k:
            out[rows], label = label, label + 1
            continue
        Y = X[rows] - X[rows].mean(0)
        axis = np.linalg.svd(Y, full_matrices=False)[2][0]
        axis = axis * np.sign(axis[np.argmax(np.abs(axis))])
        order = rows[np.lexsort((rows, Y @ axis))]
        half = len(rows) // 2
        todo += [order[half:], order[:half]]
    return out


def pulled(X: np.ndarray, label: np.ndarray, delta: float, block: int = 1 << 20) -> tuple[int, int, float, float]:
    """(kept, squares, moved, far) of groups (-1: none): rows in a group, squared sizes, how far a pull of every point to within delta / 2
    of its group's mean moves all points together, and the largest distance of a point from that mean."""
    rows = np.flatnonzero(label >= 0)
    rows = rows[np.argsort(label[rows], kind="stable")]
    if not len(rows):
        return 0, 0, 0.0, 0.0
    starts = np.flatnonzero(np.diff(label[rows], prepend=-1))
    sizes, t = np.diff(starts, append=len(rows)), X.shape[1] // 2
    moved, far, i, step = 0.0, 0.0, 0, max(1, block // max(1, X.shape[1]))
    while i < len(starts):  # whole groups, about a block of coordinates at a time
        j = max(i + 1, int(np.searchsorted(starts, starts[i] + step)))
        part, n = X[rows[starts[i] : starts[i] + sizes[i:j].sum()]], sizes[i:j]
        d = part - np.repeat(np.add.reduceat(part, starts[i:j] - starts[i], axis=0) / n[:, None], n, axis=0)
        d = np.sqrt(d[:, :t] ** 2 + d[:, t:] ** 2)
        moved, far, i = moved + float(np.maximum(d - delta / 2, 0).sum()), max(far, float(d.max(initial=0.0))), j
    return len(rows), int((sizes * sizes).sum()), moved, far


def moves(X: np.ndarray, label: np.ndarray, halves: np.ndarray, block: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """(moved, most) by row and column of halves (a row of them for each row of X, alike in a group): how far a pull to within so much of
    the group's mean moves the row's points together, and at most. Rows of no group (-1) have NaN."""
    moved, most = np.full(halves.shape, np.nan), np.full(halves.shape, np.nan)
    rows = np.flatnonzero(label >= 0)
    rows = rows[np.argsort(label[rows], kind="stable")]
    starts = np.flatnonzero(np.diff(label[rows], prepend=-1))
    sizes, t = np.diff(starts, append=len(rows)), X.shape[1] // 2
    i, step = 0, max(1, block // max(1, X.shape[1]))
    while i < len(starts):  # whole groups, about a block of coordinates at a time
        j = max(i + 1, int(np.searchsorted(starts, starts[i] + step)))
        at, n = rows[starts[i] : starts[i] + sizes[i:j].sum()], sizes[i:j]
        d = X[at] - np.repeat(np.add.reduceat(X[at], starts[i:j] - starts[i], axis=0) / n[:, None], n, axis=0)
        d = np.sqrt(d[:, :t] ** 2 + d[:, t:] ** 2)
        for c in range(halves.shape[1]):
            beyond = np.maximum(d - halves[at, c][:, None], 0)
            moved[at, c], most[at, c] = beyond.sum(1), beyond.max(1, initial=0.0)
        i = j
    return moved, most


def split_oversize(X: np.ndarray, cluster: np.ndarray, k: int) -> np.ndarray:
    """Clusters of 2k or more rows cut into parts of k to 2k-1 by a plain greedy sweep inside; trash (-1) stays."""
    out, label = np.full(len(X), -1), 0
    for c in np.unique(cluster[cluster >= 0]):
        rows = np.flatnonzero(cluster == c)
        m = len(rows) // k
        if m < 2:
            out[rows], label = label, label + 1
            continue
        left = rows
        for part in range(m):
            if part == m - 1:
                pick = np.arange(len(left))
            else:
                D = Distances(X[left])
                p = int(np.argmax(D.to(X[left].mean(0))))
                pick = np.append(_members(D.row(p), p, np.ones(len(left), bool), k), p)
            out[left[pick]], label = label, label + 1
            left = np.delete(left, pick)
    return out


def smallest_circle(points: np.ndarray, seed: int = 0) -> tuple[float, float, float]:
    """Centre and radius of the smallest circle around points: expected linear time."""
    P = np.random.default_rng(seed).permutation(np.unique(points, axis=0))

    def by_two(a, b):
        c = (a + b) / 2
        return c[0], c[1], float(np.hypot(*(a - c)))

    def by_three(a, b, c):
        d = 2 * (a[0] * (b[1] - c[1]) + b[0] * (c[1] - a[1]) + c[0] * (a[1] - b[1]))
        if abs(d) < 1e-18:
            return max((by_two(p, q) for p, q in ((a, b), (a, c), (b, c))), key=lambda z: z[2])
        s = [(p * p).sum() for p in (a, b, c)]
        x = (s[0] * (b[1] - c[1]) + s[1] * (c[1] - a[1]) + s[2] * (a[1] - b[1])) / d
        y = (s[0] * (c[0] - b[0]) + s[1] * (a[0] - c[0]) + s[2] * (b[0] - a[0])) / d
        return x, y, float(np.hypot(a[0] - x, a[1] - y))

    out = lambda z, p: np.hypot(p[0] - z[0], p[1] - z[1]) > z[2] * (1 + 1e-12) + 1e-15
    z = (P[0][0], P[0][1], 0.0)
    for i in range(1, len(P)):
        if out(z, P[i]):
            z = (P[i][0], P[i][1], 0.0)
            for j in range(i):
                if out(z, P[j]):
                    z = by_two(P[i], P[j])
                    for m in range(j):
                        if out(z, P[m]):
                            z = by_three(P[i], P[j], P[m])
    return z


def geometric_median(points: np.ndarray, rounds: int = 100) -> np.ndarray:
    """The point of least summed distance, by damped reweighting from the mean."""
    c = points.mean(0)
    for _ in range(rounds):
        d = np.sqrt(((points - c) ** 2).sum(1))
        w = 1 / np.maximum(d, 1e-12)
        new = (points * w[:, None]).sum(0) / w.sum()
        if np.abs(new - c).max() < 1e-12:
            break
        c = new
    return c


def edit_distance(a: np.ndarray, b: np.ndarray, eps: float) -> int:
    """Edit distance on real sequences: samples match if both coordinates differ by at most eps; else each edit costs one."""
    before = np.arange(len(b) + 1)
    for i, p in enumerate(a, 1):
        miss = (np.abs(b - p) > eps).any(1) if len(b) else np.zeros(0, bool)
        here = np.minimum(before[:-1] + miss, before[1:] + 1)
        here = np.concatenate([[i], here])
        before = np.minimum.accumulate(here - np.arange(len(here))) + np.arange(len(here))
    return int(before[-1])


def padded(sequences: list[np.ndarray]) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(positions, lengths, samples x rows x 2) of sequences of about one length: up to each power of two."""
    lengths, out = np.array([len(s) for s in sequences], int), []
    top = np.maximum(1, 2 ** np.ceil(np.log2(np.maximum(lengths, 1))).astype(int))
    for most in np.unique(top):
        at = np.flatnonzero(top == most)
        P = np.zeros((most, len(at), 2))
        for j, i in enumerate(at):
            P[: lengths[i], j] = sequences[i]
        out.append((at, lengths[at], P))
    return out


def edit_row(a: np.ndarray, groups: list[tuple[np.ndarray, np.ndarray, np.ndarray]], n: int, eps: float) -> np.ndarray:
    """edit_distance of one sequence to each of n padded ones, all rows of a group at once."""
    out = np.zeros(n, np.int64)
    for at, lengths, P in groups:
        small = np.int16 if max(len(P), len(a)) < 1 << 14 else np.int32
        down = np.arange(len(P) + 1, dtype=small)[:, None]
        before = np.repeat(down, len(at), 1)
        for i, p in enumerate(a, 1):
            miss = (np.abs(P[..., 0] - p[0]) > eps) | (np.abs(P[..., 1] - p[1]) > eps)
            here = np.minimum(before[:-1] + miss, before[1:] + 1)
            before[0] = i
            if len(P) > 8:
                before[1:] = here
                before -= down
                before = np.minimum.accumulate(before, axis=0)
                before += down
                continue
            for j in range(len(P)):
                np.minimum(here[j], before[j] + 1, out=before[j + 1])
        out[at] = before[lengths, np.arange(len(at))]
    return out
