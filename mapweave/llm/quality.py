"""Quality by importance resampling: the log ratio of two hashed n-gram models, sampled by Gumbel top-k.

The raw model counts hashed word unigrams and bigrams of every document; the target model counts those of documents
labelled good, from a bounded sample of labelled rows (``LABEL_ROWS``). A document's weight is its log importance
weight: the log ratio target/raw summed over its n-grams. The target model has seen few texts and gives too little to
n-grams of new ones, so a constant per n-gram, calibrated on labelled rows that it has not counted, is taken off the
log ratio; a weight of 0 then parts good from poor rows best, whatever their lengths. (``per="gram"`` divides the weight
by the number of n-grams instead.) Sampling k documents without replacement in proportion to exp(weight / temperature)
means keeping the k largest sums of weight / temperature and a Gumbel variate; the variate comes from a hash of the id,
so it is repeatable. Without a given k, k is the number of documents of weight 0 or more: a document far from that is
kept or goes almost surely, one near it by chance.

Null and empty texts have no n-grams and weigh 0. Rows that tie with the k-th sum are all kept, so repeated rows
share one fate; rows that repeat an id share the variate. Rows with a null id share one too. Without labelled rows all
weights are 0 and every row is kept; labels of null id or null quality are left out. An empty table gives an empty
table. Texts are read whole; counts cover all documents. Columns other than id and text are kept and not read,
whatever their names. A fifth of the labelled sample calibrates the cut and takes no part in the target model. What is
collected: one number per hash bucket (``BUCKETS``), one weight per labelled id up to ``LABEL_ROWS``, and histograms of
fixed size."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mapweave.llm.common import Materialised, append_columns, filter_rows, ship_package, smallest_by_hash
from mapweave.llm.fast_tokens import mix, token_hashes

BUCKETS = 1 << 16
LABEL_ROWS = 20_000
TEMPERATURE = 1.0


def features(text: str | None) -> np.ndarray:
    """Hash buckets of all unigrams and bigrams of a text (words and runs of other characters, case kept)."""
    one = token_hashes(text)
    two = mix(one[:-1] * np.uint64(3) + one[1:])
    return (np.concatenate([one, two]) >> np.uint64(64 - BUCKETS.bit_length() + 1)).astype(np.int64)


def count_models(df: DataFrame, good_ids: DataFrame, id_col: str, text_col: str) -> tuple[np.ndarray, np.ndarray]:
    """Bucket counts over all rows and over rows whose id is in ``good_ids`` (bounded, broadcast). One pass; each
    task sends its own sums."""
    ship_package(df.sparkSession)
    flagged = df.select(F.col(f"`{id_col}`").alias("_id"), F.col(f"`{text_col}`").alias("_text")).join(F.broadcast(good_ids.select(F.col(id_col).alias("_id"), F.lit(True).alias("_good")).distinct()), "_id", "left").select("_text", "_good")

    def run(batches: Iterator[pa.RecordBatch]):
        raw, good = np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, np.int64)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                flags = part.column(1).to_pylist()
                found = [features(t) for t in part.column(0).to_pylist()]
                raw += np.bincount(np.concatenate(found), minlength=BUCKETS)
                if marked := [f for f, flag in zip(found, flags, strict=True) if flag]:
                    good += np.bincount(np.concatenate(marked), minlength=BUCKETS)
        at = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(raw[at], pa.int64()), pa.array(good[at], pa.int64())], names=["bucket", "raw", "good"])

    summed = flagged.mapInArrow(run, "bucket int, raw bigint, good bigint").groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("good").alias("good"))
    raw, good = np.zeros(BUCKETS), np.zeros(BUCKETS)
    for row in summed.collect():  # at most BUCKETS rows
        raw[row[0]], good[row[0]] = row[1], row[2]
    return raw, good


def log_ratio(raw: np.ndarray, good: np.ndarray, smoothing: float = 0.25) -> np.ndarray:
    """log target/raw by bucket; the target model is smoothed towards the raw one."""
    if not good.sum():
        return np.zeros(len(raw), np.float32)
    p = (raw + smoothing) / (raw.sum() + smoothing * len(raw))
    q = (good + smoothing * len(raw) * p) / (good.sum() + smoothing * len(raw))
    return np.log(q / p).astype(np.float32)


def weight(text: str | None, ratio: np.ndarray, offset: float = 0.0, per: str = "text") -> float:
    """The log importance weight of a text, ``offset`` taken off per n-gram; its mean per n-gram with ``per`` "gram"."""
    found = features(text)
    total = float(ratio[found].sum(dtype=np.float64)) - offset * len(found)
    return total / max(1, len(found)) if per == "gram" else total


def gumbel(key: str, seed: int) -> float:
    """A standard Gumbel variate fixed by the key."""
    import hashlib

    u = (int.from_bytes(hashlib.blake2b(f"{seed}:{key}".encode(), digest_size=7).digest(), "big") + 0.5) / 2.0**56
    return -math.log(-math.log(u))


def kth_largest(df: DataFrame, col: str, k: int) -> float:
    """The k-th largest value, by histograms of 4,096 bins that narrow down; collects bins and at most 20,000 values."""
    low, high, above = *df.agg(F.min(col), F.max(col)).first(), 0
    for _ in range(12):
        inside = df.filter((F.col(col) >= low) & (F.col(col) <= high))
        width = (high - low) / 4096
        if width <= 0 or not math.isfinite(width):
            return low
        bins = dict(inside.groupBy(F.least(F.floor((F.col(col) - low) / width), F.lit(4095)).cast("int").alias("b")).count().collect())
        for b in sorted(bins, reverse=True):
            if above + bins[b] >= k:
                break
            above += bins[b]
        bounds = inside.filter(F.least(F.floor((F.col(col) - low) / width), F.lit(4095)) == b)
        if bins[b] <= 20_000:
            return sorted((r[0] for r in bounds.select(col).collect()), reverse=True)[k - above - 1]
        low, high = bounds.agg(F.min(col), F.max(col)).first()
    return low


def best_cut(weights: list[tuple[float, int]]) -> float:
    """The ratio that separates good from poor labelled rows with the fewest errors, each class weighing the same; the
    middle of the widest such gap."""
    good, poor = sum(1 for _, y in weights if y), sum(1 for _, y in weights if not y)
    if not good or not poor:
        return -math.inf
    order = sorted(weights)
    lost, wrong, best, cut = 0, poor, None, -math.inf
    for i, (w, y) in enumerate(order):
        lost += bool(y)
        wrong -= not y
        if i + 1 < len(order) and order[i + 1][0] == w:
            continue
        right = order[i + 1][0] if i + 1 < len(order) else w + 1
        loss = (lost / good + wrong / poor, w - right)
        if best is None or loss < best:
            best, cut = loss, w + 0.5 * (right - w)
    return cut


class Resampler:
    """Fitted models with the k-th sum of the corpus they were fitted on."""

    def __init__(self, ratio: np.ndarray, temperature: float, seed: int, per: str):
        self.ratio, self.temperature, self.seed, self.per = ratio, temperature, seed, per
        self.offset, self.k, self.threshold = 0.0, 0, -math.inf

    def scorer(self):
        ratio, offset, temperature, seed, threshold, per = self.ratio, self.offset, self.temperature, self.seed, self.threshold, self.per

        def one(doc_id, text):
            w = weight(text, ratio, offset, per)
            key = w / temperature + gumbel(str(doc_id), seed)
            return w, key, key >= threshold

        return one


def _fit(df: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, k: int | None, temperature: float, seed: int, label_rows: int, per: str) -> tuple[Resampler, Materialised, DataFrame]:
    """The fitted model, what is stored of every row, and its id, weight and sum."""
    if per not in ("text", "gram"):
        raise ValueError(f"per must be text or gram, not {per}")
    # one row per labelled id (the larger label wins), so that repeated label rows count once
    sample = smallest_by_hash(labels.filter(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(F.col(id_col)).agg(F.max(label_col).alias("_y")), id_col, label_rows)
    # a fifth stays out of the target model: texts that were counted weigh more than others of their kind
    held = Materialised(sample.withColumn("_out", F.pmod(F.xxhash64(F.lit(23), F.col(id_col)), F.lit(5)) == 0), "labels")
    raw, good = count_models(df, held.df.filter("_y = 1 and not _out"), id_col, text_col)
    fitted = Resampler(log_ratio(raw, good), temperature, seed, per)
    stored = Materialised(_totals(df, fitted.ratio, seed, id_col, text_col), "weights")
    mean = F.col("total") / F.greatest("grams", F.lit(1))
    # one mean per labelled id (of rows that repeat it, their mean): at most ``label_rows``
    known = stored.df.join(F.broadcast(held.df.select(F.col(id_col).alias("_id"), "_y", "_out")), "_id").groupBy("_id", "_y", "_out").agg(F.avg(mean).alias("mean")).select("mean", "_y", "_out").collect()
    out = [(r[0], r[1]) for r in known if r[2]]
    cut = best_cut(out if len({y for _, y in out}) == 2 else [(r[0], r[1]) for r in known])
    fitted.offset = cut if math.isfinite(cut) else 0.0
    w = F.col("total") - F.lit(fitted.offset) * F.col("grams")
    w = w / F.greatest("grams", F.lit(1)) if per == "gram" else w
    scored = stored.df.select("_id", w.alias("weight"), (w / F.lit(float(temperature)) + F.col("noise")).alias("sum"))
    n = scored.count()
    fitted.k = min(n, k) if k is not None else scored.filter("weight >= 0").count() if math.isfinite(cut) else n
    if n:
        fitted.threshold = math.inf if fitted.k <= 0 else -math.inf if fitted.k >= n else kth_largest(scored, "sum", fitted.k)
    held.drop()
    return fitted, stored, scored


def fit(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", k: int | None = None, temperature: float = TEMPERATURE, seed: int = 7, label_rows: int = LABEL_ROWS, per: str = "text") -> Resampler:
    """Counts both models, calibrates the constant on the labelled sample and finds the k-th sum."""
    fitted, stored, _ = _fit(df, labels, id_col, text_col, label_col, k, temperature, seed, label_rows, per)
    stored.drop()
    return fitted


def resample(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", k: int | None = None, temperature: float = TEMPERATURE, seed: int = 7, label_rows: int = LABEL_ROWS, per: str = "text") -> DataFrame:
    """id, weight, sum and selected of every row, by a model fitted on the same rows: texts are read twice, not thrice."""
    fitted, _, scored = _fit(df, labels, id_col, text_col, label_col, k, temperature, seed, label_rows, per)
    return scored.select(F.col("_id").alias(id_col), "weight", "sum", (F.col("sum") >= F.lit(fitted.threshold)).alias("selected"))


def _totals(df: DataFrame, ratio: np.ndarray, seed: int, id_col: str, text_col: str) -> DataFrame:
    """_id, summed log ratio, number of n-grams and Gumbel variate of every row."""

    def factory():
        def work(ids, texts):
            found = [features(t) for t in texts]
            return [[float(ratio[f].sum(dtype=np.float64)) for f in found], [len(f) for f in found], [gumbel(str(i), seed) for i in ids]]

        return work

    fields = [("total", "double", pa.float64()), ("grams", "bigint", pa.int64()), ("noise", "double", pa.float64())]
    return append_columns(df, [id_col], [id_col, text_col], fields, factory).withColumnRenamed(id_col, "_id")


def _scored(df: DataFrame, model: Resampler, id_col: str, text_col: str) -> DataFrame:
    def factory():
        one = model.scorer()
        return lambda ids, texts: list(zip(*[one(i, t) for i, t in zip(ids, texts, strict=True)], strict=True)) or [[], [], []]

    fields = [("weight", "double", pa.float64()), ("sum", "double", pa.float64()), ("selected", "boolean", pa.bool_())]
    return append_columns(df, [id_col], [id_col, text_col], fields, factory)


def score(df: DataFrame, model: Resampler, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, weight, sum (weight over temperature plus the Gumbel variate) and selected."""
    return _scored(df, model, id_col, text_col)


def keep_selected(df: DataFrame, model: Resampler, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The selected rows of ``df`` with all their columns; no shuffle."""

    def factory():
        one = model.scorer()
        return lambda ids, texts: [one(i, t)[2] for i, t in zip(ids, texts, strict=True)]

    return filter_rows(df, [id_col, text_col], factory)
