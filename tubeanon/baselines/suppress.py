"""Suppression alone: keep the trajectories that stand in some anonymity set, drop all others, move nothing."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import blocks
from ..operators.clustering import matrix_of
from ..operators.verify import colocated_pairs, crowded
from ..plans.pipeline import store


#: Neighbours that a block lists of each trajectory.
LISTED = 12


def _by_lists(vectors: DataFrame, k: int, delta: float, method: str, listed: int = LISTED) -> DataFrame:
    """suppress_only from counts and some neighbours of each trajectory; a list of fewer than the count is searched again in
    full before it says no."""
    vectors, most = store(vectors, "vectors"), max(listed, k)
    if method == "disk":
        near = store(blocks.neighbours(vectors, delta / 2, most), "near")
        full = near.where(F.col("n") >= k - 1).select("traj_id")
        # Whoever has fewer than k - 1 neighbours has all of them listed.
        few = near.where(F.col("n") < k - 1).select("traj_id", F.explode("near").alias("b"))
        return full.unionByName(few.join(full.select(F.col("traj_id").alias("b")), "b", "left_semi").select("traj_id").distinct())
    if method not in ("exact", "degree"):
        raise ValueError("method is 'exact', 'degree' or 'disk'")
    near = store(blocks.neighbours(vectors, delta, most, k if method == "exact" and k > 2 else 0), "near")
    alive = near.where(F.col("n") >= k - 1)
    while True:
        ids = alive.select(F.col("traj_id").alias("b"))
        left = alive.select("traj_id", F.explode("near").alias("b")).join(ids, "b", "left_semi").groupBy("traj_id").agg(F.count("*").alias("left"))
        counted = store(alive.join(left, "traj_id", "left").withColumn("left", F.coalesce("left", F.lit(0))), "core")
        short = counted.where(F.col("left") < k - 1)
        if short.isEmpty():
            break
        listed_all = F.size("near") == F.col("n")
        if short.where(~listed_all).isEmpty():
            alive = counted.where(F.col("left") >= k - 1).drop("left")
            continue
        # Lists among those that are left, with counts of their own.
        left_vectors = vectors.join(counted.where((F.col("left") >= k - 1) | ~listed_all).select("traj_id"), "traj_id", "left_semi")
        near = store(blocks.neighbours(left_vectors, delta, most, k if method == "exact" and k > 2 else 0), "near")
        alive = near.where(F.col("n") >= k - 1)
    if method == "degree" or k <= 2:
        return counted.select("traj_id")
    sure, open_ = counted.where("clique").select("traj_id"), counted.where("NOT clique").select("traj_id")
    if open_.isEmpty():
        return sure
    core = store(vectors.join(counted.select("traj_id"), "traj_id", "left_semi"), "core")
    pairs = store(blocks.near_pairs_of(core, open_, delta), "open")

    def search(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"traj_id": [key[0]] if blocks.clique_around(matrix_of(frame)[1], k - 1, delta) else []}, dtype="int64")

    around = pairs.join(core.select(F.col("traj_id").alias("b"), "xs", "ys"), "b").select("a", F.col("b").alias("traj_id"), "xs", "ys")
    return sure.unionByName(around.groupBy("a").applyInPandas(search, "traj_id long"))


def suppress_only(vectors: DataFrame, k: int, delta: float, method: str = "exact", ticks: tuple[int, ...] = (0,), dense: bool | None = None) -> DataFrame:
    """(traj_id) of trajectories that stay. Where cells part the rows too little (dense; decided by counts unless given), no pairs
    are kept: some neighbours of each trajectory decide, and all of them where some don't.

    'degree': members of the (k-1)-core of the co-location graph, a superset. 'disk': trajectories within delta/2 of one that
    has k such neighbours, itself counted: a subset, as all of those are within delta of each other. 'exact': members of a
    clique of k, searched in each core neighbourhood.
    """
    if crowded(vectors, delta / 2 if method == "disk" else delta, ticks) if dense is None else dense:
        return _by_lists(vectors, k, delta, method)
    if method == "disk":
        near = colocated_pairs(vectors, delta / 2, ticks)
        both = near.select("a", "b").unionByName(near.select(F.col("b").alias("a"), F.col("a").alias("b")))
        full = both.groupBy("a").agg(F.count("*").alias("n")).where(F.col("n") >= k - 1).select("a")
        return full.select(F.col("a").alias("traj_id")).unionByName(both.join(full, "a").select(F.col("b").alias("traj_id"))).distinct()
    pairs = colocated_pairs(vectors, delta, ticks).select("a", "b")
    edges = store(pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))), "edges")
    while True:
        keep = edges.groupBy("a").agg(F.count("*").alias("n")).where(F.col("n") >= k - 1).select("a")
        pruned = store(edges.join(keep, "a", "left_semi").join(keep.select(F.col("a").alias("b")), "b", "left_semi").select("a", "b"), "core")
        if pruned.count() == edges.count():
            break
        edges = pruned
    if method == "degree":
        return edges.select(F.col("a").alias("traj_id")).distinct()
    if method != "exact":
        raise ValueError("method is 'exact', 'degree' or 'disk'")
    # Around each trajectory: its neighbours and the edges among them, an equi-join on a shared end.
    inner = edges.alias("e").join(edges.alias("f"), F.col("e.a") == F.col("f.a")).where("e.b < f.b").select(
        F.col("e.a").alias("a"), F.col("e.b").alias("u"), F.col("f.b").alias("v"),
    )
    inner = inner.join(edges.select(F.col("a").alias("u"), F.col("b").alias("v")), ["u", "v"])

    def has_clique(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        near: dict = {}
        for u, v in zip(frame["u"], frame["v"]):
            near.setdefault(u, set()).add(v), near.setdefault(v, set()).add(u)

        def grow(candidates: set, need: int) -> bool:
            if need == 0:
                return True
            while len(candidates) >= need:
                u = max(candidates, key=lambda x: (len(near[x] & candidates), -x))
                if grow(candidates & near[u], need - 1):
                    return True
                candidates = candidates - {u}
            return False

        return pd.DataFrame({"traj_id": [key[0]] if grow(set(near), k - 1) else []}, dtype="int64")

    if k <= 2:
        return edges.select(F.col("a").alias("traj_id")).distinct()
    return inner.groupBy("a").applyInPandas(has_clique, "traj_id long")
