"""Exact top-k inner-product search by pivot-table elimination.

Components become integers floor(256 x). Distances from every vector to a few pivots are computed once and stored.
For a query q and a vector x the triangle inequality gives d(q,x) >= max over pivots |d(q,p) - d(x,p)|, hence an
upper bound on the score (|q|^2 + |x|^2 - d^2) / 2. It is used twice:

1. Vectors and queries are dealt into blocks by their nearest pivot. Each query block meets one block of its own pivot
   first, which gives every query k scores to beat. From the ranges of the distances in two blocks the same inequality
   bounds all scores between them; pairs of blocks under the scores to beat are never sent anywhere.
2. In a pair of blocks a query's vectors are scored in descending bound until the next bound is under its k-th score.

Vectors that are null, or hold null or non-finite components, take no part, nor do rows without an id; empty vectors
score 0 with each other. Vectors meet only vectors of their own length. Ties go to the smaller id. A query never
meets rows of its own id; repeated rows are candidates each. Query rows that are equal are one query; rows that
repeat a query's id with another vector are queries of their own, each with its ranks. Vectors whose products don't
fit a double exactly are ranked by whole numbers of any size; a score that a long can't hold is null. An empty table
gives an empty table; other columns are not read. Pivots come from a bounded sample (``PIVOT_SAMPLE``); any pivots
give the same result."""

from __future__ import annotations

from collections.abc import Iterator
from math import floor

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from mapweave.llm.common import Materialised, ship_package

SCALE = 256
PIVOTS, PIVOT_SAMPLE = 12, 512
#: Vectors of a block: one task holds one block of queries and one of candidates.
BLOCK_ROWS = 4_096
#: Candidate blocks that a task compares with all query blocks by their ranges.
PAIR_BLOCKS = 1_000
_SLACK = 1e-6


def finite_rows(df: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """Ids and vectors (doubles) of the rows that take part."""
    v = F.col(f"`{vector_col}`").cast("array<double>")
    fine = v.isNotNull() & F.col(f"`{id_col}`").isNotNull() & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return df.filter(fine).select(F.col(f"`{id_col}`").cast("bigint").alias("id"), v.alias("v"))


def _exact_limit(size: int) -> float:
    """Components under it give inner products of ``size`` terms that a double holds exactly."""
    return float(floor((2**52 / max(1, size)) ** 0.5))


def quantised(vectors) -> tuple[np.ndarray, list[list[int] | None]]:
    """floor(256 x) as a matrix of doubles, and as integers of any size for the rows whose products need them (those
    rows are 0 in the matrix)."""
    raw = np.array([np.asarray(v, np.float64) for v in vectors], np.float64).reshape(len(vectors), -1)
    size, wide = raw.shape[1], np.zeros(len(raw), bool)
    wide = (np.abs(raw) >= _exact_limit(size) / SCALE - 1).any(axis=1)
    exact = [None] * len(raw)
    for i in np.flatnonzero(wide):
        exact[i] = [int(x) * SCALE if abs(x) >= 2.0**53 else floor(x * SCALE) for x in raw[i].tolist()]
    return np.where(wide[:, None], 0.0, np.floor(np.where(wide[:, None], 0.0, raw) * SCALE)), exact


def choose_pivots(sample: np.ndarray, count: int) -> np.ndarray:
    """Farthest-first from the vector farthest from the mean: pivots far apart give larger lower bounds."""
    if not len(sample):
        return sample
    chosen = [int(((sample - sample.mean(axis=0)) ** 2).sum(axis=1).argmax())]
    near = ((sample - sample[chosen[0]]) ** 2).sum(axis=1)
    while len(chosen) < min(count, len(sample)):
        chosen.append(int(near.argmax()))
        near = np.minimum(near, ((sample - sample[chosen[-1]]) ** 2).sum(axis=1))
    return sample[chosen]


def distances(x: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    return np.stack([np.sqrt(((x - p) ** 2).sum(axis=1)) for p in pivots], axis=1) if len(pivots) else np.zeros((len(x), 0))


def search_block(qid: np.ndarray, q: list, cid: np.ndarray, c: list, pivots: np.ndarray, k: int, beat: np.ndarray | None = None) -> list[tuple[int, int, int]]:
    """(place of the query in ``q``, candidate, score) of each query's k best in one block, exact. Scores under ``beat``
    (one for each query, nan for none) may be left out."""
    order = np.argsort(cid, kind="stable")
    cid = cid[order]
    (cf, c_wide), (qf, q_wide) = quantised([c[i] for i in order]), quantised(q)
    wide_rows = [i for i, x in enumerate(c_wide) if x is not None]
    plain = np.array([x is None for x in c_wide], bool)
    norm_c, norm_q = (cf**2).sum(axis=1), (qf**2).sum(axis=1)
    to_c, to_q = distances(cf, pivots), distances(qf, pivots)
    whole = lambda f, w, i: w[i] if w[i] is not None else [int(x) for x in f[i]]
    out = []
    for i in range(len(q)):
        mine = None if q_wide[i] is None else q_wide[i]
        best: list[tuple[int, int]] = []
        exactly = wide_rows if mine is None else range(len(cid))
        if exactly:
            own = mine or whole(qf, q_wide, i)
            best = sorted((-sum(a * b for a, b in zip(own, whole(cf, c_wide, j), strict=True)), int(cid[j])) for j in exactly if cid[j] != qid[i])[:k]
        if mine is None:
            low = np.abs(to_c - to_q[i]).max(axis=1, initial=0.0)
            # rounding of the distances can't lift a bound by more than the slack
            bound = 0.5 * (norm_q[i] + norm_c - low * low) + _SLACK * (norm_q[i] + norm_c) + 1
            bound[(cid == qid[i]) | ~plain] = -np.inf
            floor_ = -np.inf if beat is None or np.isnan(beat[i]) else beat[i]
            left = np.flatnonzero((bound >= floor_) & (bound > -np.inf))
            step = max(64, 4 * k)
            while len(left):
                if len(left) > step:
                    part = np.argpartition(-bound[left], step)
                    now, left = left[part[:step]], left[part[step:]]
                else:
                    now, left = left, left[:0]
                scores = cf[now] @ qf[i]
                best = sorted([*best, *zip((-scores).astype(np.int64).tolist(), cid[now].tolist(), strict=True)])[:k]
                if len(best) == k and len(left):
                    left = left[bound[left] >= -best[-1][0]]
                step *= 4
        out += [(i, b, -s) for s, b in best]
    return out


def order_key(score: int) -> tuple[int, str]:
    """A number of any size as (signed count of digits, digits), which sort like the number."""
    if score >= 0:
        return len(str(score)), str(score)
    width = len(str(-score))
    return -width, str(10**width + score).zfill(width)


def _located(rows: DataFrame, table: dict[int, np.ndarray]) -> DataFrame:
    """Rows with their length, nearest pivot (-1 for vectors that need wide numbers), squared norm and distances."""
    shared = rows.sparkSession.sparkContext.broadcast(table)

    def run(batches: Iterator[pa.RecordBatch]):
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                part = batch.slice(at, 4096)
                vectors = part.column(1).to_pylist()
                size = np.array([len(v) for v in vectors], np.int64)
                cell, norm, far = np.zeros(len(size), np.int64), np.zeros(len(size)), [[]] * len(size)
                for n in np.unique(size):
                    which = np.flatnonzero(size == n)
                    matrix, wide = quantised([vectors[i] for i in which])
                    d = distances(matrix, shared.value.get(int(n), np.zeros((0, n))))
                    norm[which] = (matrix**2).sum(axis=1)
                    cell[which] = [-1 if w is not None else c for w, c in zip(wide, d.argmin(axis=1) if d.shape[1] else np.zeros(len(which), int), strict=True)]
                    for i, one in zip(which, d.tolist(), strict=True):
                        far[i] = one
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(size, pa.int32()), pa.array(cell, pa.int32()), pa.array(norm, pa.float64()), pa.array(far, pa.list_(pa.float64()))], names=["id", "v", "len", "cell", "norm", "far"])

    return rows.mapInArrow(run, "id bigint, v array<double>, len int, cell int, norm double, far array<double>")


def _ranges(rows: DataFrame, pivots: int, prefix: str, *more) -> DataFrame:
    """Ranges of distances and the largest norm of every block."""
    at = lambda i: F.get("far", F.lit(i))
    ranges = [F.array(*[f(at(i)) for i in range(pivots)]).alias(f"{prefix}{n}") for f, n in ((F.min, "lo"), (F.max, "hi"))]
    return rows.groupBy("len", "cell", "sub").agg(F.max("norm").alias(f"{prefix}norm"), *ranges, *more).withColumnRenamed("cell", f"{prefix}cell").withColumnRenamed("sub", f"{prefix}sub")


def top_k(df: DataFrame, queries: DataFrame, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", block_rows: int = BLOCK_ROWS, pivots: int = PIVOTS) -> DataFrame:
    """query_id, rank, vec_id, score: the k best rows of ``df`` for every row of ``queries`` (same columns). A block pair
    gives at most k rows per query to the final ranking. Stores both sides with their distances in the shared folder."""
    ship_package(df.sparkSession)
    sample = [r[0] for r in finite_rows(df, id_col, vector_col).orderBy(F.xxhash64(F.lit(5), "id"), "id").limit(PIVOT_SAMPLE).select("v").collect()]
    by_length: dict[int, list] = {}
    for v in sample:
        by_length.setdefault(len(v), []).append(v)
    table = {size: choose_pivots(np.array([x for x, w in zip(*quantised(vs), strict=True) if w is None]).reshape(-1, size), pivots) for size, vs in by_length.items()}

    def dealt(rows: DataFrame, label: str) -> tuple[DataFrame, int]:
        kept = Materialised(_located(rows, table), label).df
        most = kept.groupBy("len", "cell").count().agg(F.max("count")).first()[0] or 0
        parts = max(1, -(-most // block_rows))
        # dealt by place in the stored table, so that equal rows spread; the number tells equal query ids apart
        return kept.withColumn("no", F.monotonically_increasing_id()).withColumn("sub", F.pmod(F.xxhash64("no"), F.lit(parts)).cast("int")), parts

    (rows, _), (asked, q_parts) = dealt(finite_rows(df, id_col, vector_col), "vectors"), dealt(finite_rows(queries, id_col, vector_col).dropDuplicates(), "queries")
    schema = "no bigint, query_id bigint, vec_id bigint, score bigint, width int, digits string"

    def work(key, c: pd.DataFrame, q: pd.DataFrame) -> pd.DataFrame:
        found = []
        if len(c) and len(q):
            size = int(key[0])
            beat = q["beat"].to_numpy(np.float64) if "beat" in q else None
            found = search_block(q["id"].to_numpy(), q["v"].tolist(), c["id"].to_numpy(), c["v"].tolist(), table.get(size, np.zeros((0, size))), k, beat)
        at = [f[0] for f in found]
        width, digits = zip(*[order_key(f[2]) for f in found], strict=True) if found else ([], [])
        score = [f[2] if -(1 << 63) <= f[2] < 1 << 63 else None for f in found]
        return pd.DataFrame({"no": [q["no"].iloc[i] for i in at], "query_id": [q["id"].iloc[i] for i in at], "vec_id": [f[1] for f in found], "score": pd.Series(score, dtype=object), "width": width, "digits": pd.Series(digits, dtype=object)})

    # first meeting: the queries of a pivot with one block of candidates of that pivot
    first = rows.filter("sub = 0").withColumn("qsub", F.explode(F.sequence(F.lit(0), F.lit(q_parts - 1))))
    seeds = first.groupBy("len", "cell", "qsub").cogroup(asked.withColumnRenamed("sub", "qsub").groupBy("len", "cell", "qsub")).applyInPandas(work, schema)
    # rounding to a double can't lift a score to beat by more than the margin
    beat = seeds.groupBy("no").agg(F.count("score").alias("n"), F.min("score").cast("double").alias("least")).filter(F.col("n") >= k).select("no", (F.col("least") - F.abs("least") * 1e-12).alias("beat"))
    seeded = Materialised(asked.join(beat, "no", "left"), "seeded").df
    # ranges of blocks against each other; a pair stays if a score in it can reach the lowest score to beat
    q_blocks = _ranges(seeded, pivots, "q", F.min(F.coalesce("beat", F.lit(float("-inf")))).alias("qbeat"))
    c_blocks = _ranges(rows, pivots, "c")
    salts = max(1, -(-c_blocks.count() // PAIR_BLOCKS))
    met = q_blocks.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))).join(c_blocks.withColumn("salt", F.pmod(F.xxhash64("ccell", "csub"), F.lit(salts)).cast("int")), ["len", "salt"])
    gap = F.array_max(F.transform(F.sequence(F.lit(0), F.lit(pivots - 1)), lambda i: F.greatest(F.get("qlo", i) - F.get("chi", i), F.get("clo", i) - F.get("qhi", i), F.lit(0.0))))
    size = F.col("qnorm") + F.col("cnorm")
    bound = 0.5 * (size - F.pow(F.coalesce(gap, F.lit(0.0)), 2)) + 2 * _SLACK * size + 2
    # a whole block's margin covers the rounding of the score to beat
    reach = (F.col("qcell") < 0) | (F.col("ccell") < 0) | (bound >= F.col("qbeat") - 1)
    pairs = Materialised(met.filter(reach).select("len", "qcell", "qsub", "ccell", "csub"), "pairs").df
    left = rows.withColumnsRenamed({"cell": "ccell", "sub": "csub"}).join(pairs, ["len", "ccell", "csub"]).select("len", "qcell", "qsub", "ccell", "csub", "id", "v")
    right = seeded.withColumnsRenamed({"cell": "qcell", "sub": "qsub"}).join(pairs, ["len", "qcell", "qsub"]).select("len", "qcell", "qsub", "ccell", "csub", "no", "id", "v", "beat")
    keys = ["len", "qcell", "qsub", "ccell", "csub"]
    parts = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInPandas(work, schema)
    ranked = parts.withColumn("rank", F.row_number().over(Window.partitionBy("no", "query_id").orderBy(F.desc("width"), F.desc("digits"), "vec_id")))
    return ranked.filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")

