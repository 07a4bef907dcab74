"""Clusterings and releases over whole tables. Their SQL is a recursive CTE, too slow over a whole table: they have none. Tests hold
the same code over some ids against that SQL (fixtures), and these against brute force."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..baselines import kernels, simple
from ..operators import clustering, kernel, measures, vectors, verify
from ..plans.pipeline import tube_anonymize
from .core import em, em_classed, relaxed, su_whole, xy
from .registry import query, r6


def rows_of(points: DataFrame) -> int:
    return points.select("traj_id").distinct().count()


# Clustering


def one_pass(k: int, radius: float, s, d):
    return clustering.fixed_radius_pass(vectors.to_vectors(em_classed(s, d)), k, radius).select("traj_id", "cluster_id", "role")


query("greedy_one_pass")(partial(one_pass, 4, 1.2))
query("greedy_one_pass_k8")(partial(one_pass, 8, 1.29))


def relaxed_whole(load, k: int, s, d):
    points = load(s, d)
    return relaxed(points, 1, k, 1.1, rows_of(points)).select("traj_id", "cluster_id", "role", "pass")


query("greedy_relaxed")(partial(relaxed_whole, em, 8))
query("greedy_relaxed_supplier")(partial(relaxed_whole, su_whole, 3))


def plain(rule: str, s, d):
    def sweep(key, frame):
        import pandas as pd

        ids, X = clustering.matrix_of(frame)
        return pd.DataFrame({"traj_id": ids, "cluster_id": ids[kernel.greedy_plain(X, 4, 0, rule).cluster]})

    return vectors.to_vectors(em_classed(s, d)).groupBy("class_lo", "class_hi").applyInPandas(sweep, "traj_id long, cluster_id long")


query("greedy_plain_last")(partial(plain, "last"))
query("greedy_plain_all")(partial(plain, "all"))


@query("split_2k")
def split_2k_whole(s, d):
    v = vectors.to_vectors(em_classed(s, d))
    parts = clustering.split_large(v, v.select("traj_id", F.lit(0).cast("long").alias("cluster_id")), 4)
    sizes = parts.groupBy("cluster_id").agg(F.count("*").alias("n"))
    return sizes.agg(F.sum(F.when(F.col("n").between(4, 7), 0).otherwise(1)).alias("bad_sizes"), F.sum("n").alias("rows"))


# Releases


def release(s, d):
    return tube_anonymize(em(s, d), 4, 0.2, 1, relax=1.1)


query("anonymize_embed")(lambda s, d: release(s, d).published.select("traj_id", "t", *xy()))
query("anonymize_supplier")(lambda s, d: tube_anonymize(su_whole(s, d), 3, 2.0, 1, relax=1.1).published.select("traj_id", "t", *xy()))
query("trash_report")(lambda s, d: measures.trash_report(release(s, d).assignment, rows_of(em(s, d))).select("role", "n", r6("rate")))
query("radius_report")(lambda s, d: measures.radius_report(release(s, d).assignment).select("cluster_id", "size", r6("radius")))
query("linkage_release")(lambda s, d: simple.linkage_rate(release(s, d).published, 0.05).select("uniques", "total", r6("rate")))


@query("anon_set_check")
def anon_set_check_whole(s, d):
    r = release(s, d)
    return verify.is_anonymity_set(r.published, r.assignment, 4, 0.2)


# Generalisation


@query("median_cut_split")
def median_cut_split_whole(s, d):
    sizes = kernels.median_cut(vectors.to_vectors(em_classed(s, d)), 30).groupBy("part").agg(F.count("*").alias("n"))
    return sizes.agg(F.count("*").alias("parts"), F.min("n").alias("least"), F.sum("n").alias("rows"))
