"""k-means over bands: many small clusterings in one shuffle, and a relational form with unrolled rounds.

Rules that make the result the same in any engine: points are ordered by (mean rounded to 9 digits, id) and seeds are
taken at equal steps of that order; squared distances are compared after rounding to 9 digits, ties go to the lower
cluster; clusters without members disappear."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mapweave.operators.pack import global_rank
from mapweave.store import ship_package


def seeds(points: np.ndarray, ids: np.ndarray, k: int, init: str = "rank") -> np.ndarray:
    """Places of the first centres."""
    n = len(points)
    k = min(k, n)
    order = np.lexsort((ids, np.round(points.mean(axis=1), 9)))
    if init == "rank":
        return order[[(2 * j + 1) * n // (2 * k) for j in range(k)]]
    if init == "farthest":
        chosen = [order[n // 2]]
        near = ((points - points[chosen[0]]) ** 2).sum(axis=1)
        while len(chosen) < k:
            chosen.append(int(near.argmax()))
            near = np.minimum(near, ((points - points[chosen[-1]]) ** 2).sum(axis=1))
        return np.array(chosen)
    if init in ("plusplus", "random"):
        rng = np.random.default_rng(int(ids.min()) & 0xFFFF)
        if init == "random":
            return rng.choice(n, k, replace=False)
        chosen = [int(rng.integers(n))]
        near = ((points - points[chosen[0]]) ** 2).sum(axis=1)
        while len(chosen) < k and near.sum() > 0:
            chosen.append(int(rng.choice(n, p=near / near.sum())))
            near = np.minimum(near, ((points - points[chosen[-1]]) ** 2).sum(axis=1))
        return np.array(chosen)
    raise ValueError(f"unknown init {init}")


def lloyd(points: np.ndarray, ids: np.ndarray, k: int, rounds: int, weights: np.ndarray | None = None, init: str = "rank") -> np.ndarray:
    """Cluster numbers after at most ``rounds`` rounds."""
    centres = points[seeds(points, ids, k, init)]
    names, before = np.arange(len(centres)), None
    w = np.ones(len(points)) if weights is None else weights.astype(float)
    labels = np.zeros(len(points), np.int64)
    for _ in range(rounds):
        d = np.empty((len(points), len(centres)))
        for j, c in enumerate(centres):
            d[:, j] = np.round(((points - c) ** 2).sum(axis=1), 9)
        at = d.argmin(axis=1)
        labels = names[at]
        if before is not None and (labels == before).all():
            break
        before = labels
        names = np.unique(labels)
        centres = np.stack([np.average(points[labels == j], axis=0, weights=w[labels == j]) for j in names])
    return labels


def renumber(labels: np.ndarray, ids: np.ndarray, counts: np.ndarray, by: str) -> np.ndarray:
    """New numbers from 0: by smallest member ("member"), or by count downwards, then smallest member ("support")."""
    keys = [(-(counts[labels == j].sum()) if by == "support" else 0, ids[labels == j].min(), j) for j in np.unique(labels)]
    new = {j: i for i, (_, _, j) in enumerate(sorted(keys))}
    return np.array([new[j] for j in labels])


CLUSTERED = "grp bigint, kind string, pid bigint, label int, up array<double>, lo array<double>, cnt bigint"


def cluster_bands(df: DataFrame, k: int, rounds: int = 20, distance: str = "mid", weight: str = "none", numbering: str = "member", init: str = "rank") -> DataFrame:
    """Clusters the rows (grp, pid, up, lo, cnt) of each group. Gives a row of kind "m" for each input row (its pid
    and label) and one of kind "b" for each cluster: the band of its bands and the sum of its counters. One shuffle
    by group; a group is held whole in a worker, so groups must be bounded by the caller."""
    ship_package(df.sparkSession)

    def work(key, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("pid", ignore_index=True)
        up, lo = np.stack(rows["up"].to_list()), np.stack(rows["lo"].to_list())
        ids, counts = rows["pid"].to_numpy(), rows["cnt"].to_numpy()
        points = (up + lo) / 2 if distance == "mid" else np.concatenate([up, lo], axis=1)
        labels = renumber(lloyd(points, ids, k, rounds, counts if weight == "count" else None, init), ids, counts, numbering)
        grp, out = int(key[0]), []
        for pid, label in zip(ids.tolist(), labels.tolist(), strict=True):
            out.append((grp, "m", pid, label, None, None, None))
        for label in range(int(labels.max()) + 1):
            own = labels == label
            out.append((grp, "b", None, label, up[own].max(axis=0).tolist(), lo[own].min(axis=0).tolist(), int(counts[own].sum())))
        # ids of 62 bits: never by way of doubles
        grps, kinds, pids, numbers, ups, los, cnts = zip(*out, strict=True)
        return pd.DataFrame({"grp": grps, "kind": kinds, "pid": pd.array(pids, "Int64"), "label": numbers, "up": pd.Series(ups, dtype=object), "lo": pd.Series(los, dtype=object), "cnt": pd.array(cnts, "Int64")})

    return df.select("grp", "pid", "up", "lo", "cnt").groupBy("grp").applyInPandas(work, CLUSTERED)


def kmeans_relational(df: DataFrame, k: int, rounds: int) -> DataFrame:
    """(grp, pid, label) of (grp, pid, point) rows with joins and aggregates only; ``rounds`` rounds unrolled."""
    mean = F.round(F.aggregate("point", F.lit(0.0), lambda a, v: a + v) / F.size("point"), 9)
    # one order of all groups gives every rank, so a group of any size needs no worker of its own
    ranked = global_rank(df.withColumn("_mean", mean), ["grp", "_mean", "pid"], "_r").drop("_mean")
    sizes = ranked.groupBy("grp").agg(F.min("_r").alias("_first"), F.count(F.lit(1)).alias("n"))
    points = ranked.join(sizes, "grp").withColumn("r", F.col("_r") - F.col("_first")).drop("_r", "_first")
    kk = F.least(F.lit(k), F.col("n"))
    picks = F.transform(F.sequence(F.lit(0), (kk - 1).cast("int")), lambda j: F.floor((2 * j + 1) * F.col("n") / (2 * kk)))
    centres = points.withColumn("j", F.array_position(picks, F.col("r").cast("bigint")) - 1).filter("j >= 0").select("grp", F.col("j").cast("int").alias("j"), F.col("point").alias("c"))
    labels = None
    for i in range(rounds):
        d = F.round(F.aggregate(F.zip_with("point", "c", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v), 9)
        labels = points.join(centres, "grp").groupBy("grp", "pid").agg(F.min(F.struct(d.alias("d"), F.col("j").alias("j"))).alias("b")).select("grp", "pid", F.col("b.j").alias("label"))
        if i + 1 < rounds:
            long = points.join(labels, ["grp", "pid"]).select("grp", "label", F.posexplode("point").alias("t", "v")).groupBy("grp", "label", "t").agg(F.avg("v").alias("a"))
            centres = long.groupBy("grp", F.col("label").alias("j")).agg(F.transform(F.array_sort(F.collect_list(F.struct("t", "a"))), lambda s: s["a"]).alias("c"))
    return labels


def kmeans_ml(df: DataFrame, k: int, seed: int = 1, weight_col: str | None = None) -> DataFrame:
    """One large clustering of (pid, point) rows with the library's distributed k-means."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = df.withColumn("features", array_to_vector("point"))
    model = KMeans(k=k, seed=seed, maxIter=20, **({"weightCol": weight_col} if weight_col else {})).fit(rows)
    return model.transform(rows).select("pid", F.col("prediction").alias("label"))
