"""Generalisation by median cuts on the flat class table, and condensation to synthetic records."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.clustering import LOCAL_COORDINATES, _parts, _with_cells, matrix_of
from ..operators.kernel import Distances


def cut_parts(X: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Part labels and, for each part, the width of its region in each attribute. Parts are halved at the median of their relatively
    widest attribute while both halves keep k rows. A region starts as the whole domain and only a cut narrows it, in the
    attribute that is cut: that is what a record of the part is generalised to."""
    whole = np.ptp(X, axis=0)
    scale = np.where(whole == 0, 1, whole)
    out, widths, todo = np.zeros(len(X), int), [], [(np.arange(len(X)), X.min(0), X.max(0))]
    while todo:
        rows, lo, hi = todo.pop()
        for a in np.argsort(-np.ptp(X[rows], axis=0) / scale, kind="stable") if len(rows) >= 2 * k else ():
            v = X[rows, a]
            m = np.sort(v, kind="stable")[(len(rows) - 1) // 2]
            low = rows[v <= m]
            if k <= len(low) <= len(rows) - k:
                above, below = lo.copy(), hi.copy()
                above[a] = below[a] = m
                todo += [(rows[v > m], above, hi), (low, lo, below)]
                break
        else:
            out[rows] = len(widths)
            widths.append(hi - lo)
    return out, np.array(widths)


def median_cut(vectors: DataFrame, k: int) -> DataFrame:
    """(class_lo, class_hi, traj_id, part, n, full, ticks): each trajectory's part, its size, and at how many ticks the part's region
    is the class's whole domain. Classes below k are left out."""

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        ids, X = matrix_of(frame)
        if len(ids) < k:
            return pd.DataFrame({"class_lo": [], "class_hi": [], "traj_id": [], "part": [], "n": [], "full": [], "ticks": []}, dtype="int64")
        part, widths = cut_parts(X, k)
        # A point is a pair of attributes; it is fully generalised if both regions are the class's.
        n_t, wide = X.shape[1] // 2, widths == np.ptp(X, axis=0)
        both = (wide[:, :n_t] & wide[:, n_t:]).sum(1)
        return pd.DataFrame({"class_lo": key[0], "class_hi": key[1], "traj_id": ids, "part": part, "n": np.bincount(part)[part], "full": both[part], "ticks": n_t})

    return vectors.groupBy("class_lo", "class_hi").applyInPandas(run, "class_lo long, class_hi long, traj_id long, part long, n long, full long, ticks long")


def wide_share(vectors: DataFrame, k: int, share: float = 1.0) -> DataFrame:
    """(points, wide): points of the generalised classes, and those whose region in x and in y covers at least `share` of the class's
    domain."""

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        ids, X = matrix_of(frame)
        if len(ids) < k:
            return pd.DataFrame({"points": [0], "wide": [0]})
        (part, widths), n_t = cut_parts(X, k), X.shape[1] // 2
        ok = widths >= share * np.ptp(X, axis=0)
        wide = (ok[:, :n_t] & ok[:, n_t:]).sum(1) * np.bincount(part, minlength=len(widths))
        return pd.DataFrame({"points": [X.shape[0] * n_t], "wide": [int(wide.sum())]})

    return vectors.groupBy("class_lo", "class_hi").applyInPandas(run, "points long, wide long").agg(F.sum("points").alias("points"), F.sum("wide").alias("wide"))


def exact_groups(X: np.ndarray, k: int) -> np.ndarray:
    """Groups of exactly k, far-apart starts first; what is left joins the last group.

    Products with the rows that are left find who may be farthest from their mean or near a start; where rounding leaves several,
    distances decide.
    """
    n, g, out = len(X), 0, np.zeros(len(X), int)
    rows, Y, sq, gone, eps = np.arange(n), X, np.einsum("ij,ij->i", X, X), np.zeros(n), np.finfo(float).eps
    top, unsure, left, total = sq.max(initial=0.0), 8 * eps * (X.shape[1] + 8), n, X.sum(0)

    def squares(p: np.ndarray) -> tuple[np.ndarray, float]:
        own = float(p @ p)
        d2 = Y @ p
        d2 *= -2
        d2 += sq
        d2 += own
        return d2, top + own

    while left >= k:
        d2, size = squares(total / left)
        d2 -= gone
        # The mean comes from a sum that rows are taken off.
        may = np.flatnonzero(d2 >= d2.max() - (unsure + eps * left * X.shape[1]) * size)
        if len(may) > 1 and (Y[may] != Y[may[0]]).any():
            may = may[np.argmax(Distances(Y[may]).to(Y[gone == 0].mean(0))) :]
        p = int(may[0])
        gone[p] = np.inf
        pick = np.zeros(0, int)
        if k > 1:
            d2, size = squares(Y[p])
            d2 += gone
            near = np.flatnonzero(d2 <= np.partition(d2, k - 2)[k - 2] + 2 * unsure * size)
            pick = near[np.argsort(Distances(Y[near]).to(Y[p]), kind="stable")[: k - 1]]
        gone[pick] = np.inf
        out[rows[p]] = out[rows[pick]] = g
        total, left, g = total - Y[p] - Y[pick].sum(0), left - k, g + 1
        if left < 0.8 * len(rows):
            keep = gone == 0
            rows, Y, sq, gone = rows[keep], Y[keep], sq[keep], gone[keep]
            total = Y.sum(0)
    out[rows[gone == 0]] = max(g - 1, 0)
    return out


def synthetic(X: np.ndarray, rng: np.random.Generator) -> np.ndarray:
    """As many records as X has, with its mean exactly and its covariance in expectation: uniform draws along the eigenvectors.

    The eigen-basis comes from the small Gram matrix, as groups have fewer rows than attributes.
    """
    n, mean = len(X), X.mean(0)
    Y = X - mean
    value, vector = np.linalg.eigh(Y @ Y.T / n)
    keep = value > 1e-12 * max(value.max(initial=0), 1e-300)
    basis = (Y.T @ vector[:, keep]) / np.sqrt(n * value[keep])
    draw = rng.uniform(-1, 1, (n, keep.sum())) * np.sqrt(3 * value[keep])
    return mean + (draw - draw.mean(0)) @ basis.T


def _with_whole_cells(vectors: DataFrame, k: int, most: int) -> DataFrame:
    """Adds `cell`: 0 where a class fits a task, else a part of it that has a multiple of k rows. What cells have beyond that forms a cell of
    its own, -1, or joins one cell if it is under k rows, so that a class has as many groups as without cells."""
    held = vectors.groupBy("class_lo", "class_hi").agg(F.sum(F.size("xs").cast("long") * 2).alias("n_all"), F.count("*").alias("n_rows"))
    # Driver round trip: one number says whether any class has to be cut.
    if (held.agg(F.max(_parts(most))).first()[0] or 0) <= 1:
        return vectors.withColumn("cell", F.lit(0).cast("long"))
    cells, own = _with_cells(vectors, k, most), ["class_lo", "class_hi", "cell"]
    sizes = cells.groupBy(*own).agg(F.count("*").alias("n"))
    rest = sizes.groupBy("class_lo", "class_hi").agg(F.sum(F.col("n") % k).alias("rest"), F.min("cell").alias("least"))
    ranked = cells.withColumn("rank", F.row_number().over(Window.partitionBy(*own).orderBy("traj_id"))).join(sizes, own).join(rest, own[:2])
    stays = (F.col("cell") == 0) | (F.col("rank") <= F.col("n") - F.col("n") % k)
    to = F.when(stays, F.col("cell")).when(F.col("rest") >= k, F.lit(-1)).otherwise(F.col("least")).cast("long")
    return ranked.withColumn("cell", to).select(*vectors.columns, "cell")


def _made(vectors: DataFrame, k: int, seed: int, most: int, columns: dict[str, str], of: Callable[[int, np.ndarray, np.ndarray], list[tuple]]) -> DataFrame:
    """Rows of of(group, its vectors, synthetic ones) for every group of every class or cell, after the keys."""
    names = ["class_lo", "class_hi", "cell", *columns]

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        (ids, X), rows, (lo, hi, cell) = matrix_of(frame), [], map(int, key)
        if len(ids) >= k:
            group = exact_groups(X, k)
            for g, own in enumerate(np.split(np.argsort(group, kind="stable"), np.cumsum(np.bincount(group))[:-1])):
                rng = np.random.default_rng([seed, lo & 0xFFFFFFFF, hi & 0xFFFFFFFF, g, *([cell + 1] if cell else [])])
                rows += [(lo, hi, cell, *r) for r in of(g, X[own], synthetic(X[own], rng))]
        return pd.DataFrame(rows, columns=names)

    cells = _with_whole_cells(vectors, k, most)
    kinds = ["class_lo long", "class_hi long", "cell long", *(f"{c} {kind}" for c, kind in columns.items())]
    # Cells are few in bytes and long in work: a count of partitions keeps them apart.
    return cells.repartition(64, "class_lo", "class_hi", "cell").groupBy("class_lo", "class_hi", "cell").applyInPandas(run, ", ".join(kinds))


def condense(vectors: DataFrame, k: int, seed: int = 0, most: int = LOCAL_COORDINATES) -> DataFrame:
    """(class_lo, class_hi, cell, group, size, fake, xs, ys): synthetic trajectories in place of each group. Classes below k vanish; one too
    large for a task is cut into cells first (cell; 0: not cut)."""

    def of(g: int, own: np.ndarray, made: np.ndarray) -> list[tuple]:
        t = own.shape[1] // 2
        return [(g, len(made), i, m[:t], m[t:]) for i, m in enumerate(made)]

    return _made(vectors, k, seed, most, {"group": "long", "size": "long", "fake": "long", "xs": "array<double>", "ys": "array<double>"}, of)


def group_report(vectors: DataFrame, k: int, seed: int = 0, most: int = LOCAL_COORDINATES) -> DataFrame:
    """(group, size, mean_error, spectrum_error) of each condensed group: distance of the means; relative error of total variance."""

    def of(g: int, own: np.ndarray, made: np.ndarray) -> list[tuple]:
        total = own.var(0).sum()
        return [(g, len(own), float(np.abs(own.mean(0) - made.mean(0)).max()), float(abs(made.var(0).sum() - total) / max(total, 1e-300)))]

    found = _made(vectors, k, seed, most, {"group": "long", "size": "long", "mean_error": "double", "spectrum_error": "double"}, of)
    return found.select("group", "size", "mean_error", "spectrum_error")
