"""Toxicity by a convolutional text classifier, trained in numpy on a bounded sample of labelled rows.

A word's embedding is the scaled sum of hashed rows for the word and its character 3- and 5-grams. Filters of several
widths slide over the embeddings; each filter's largest answer over the whole text feeds one logistic unit. Scores
are calibrated on labelled rows kept out of training, and a decision threshold is calibrated for each language there
(languages with few labelled rows share one). The language decides only where the score is cut; it is no input.

Null and empty texts are scored like a text of one unknown word. Without rows of both labels the score is the share
of positive labels (0 without rows) for every text. Repeated label rows of one id count once, the larger label
wins; of the texts that repeat a labelled id the smallest is learnt from; labels of null id or null label are left out.
Repeated rows are scored each, rows with a null id too. An empty table gives an empty table. Other columns stay as they
are. Bounds of the training sample, and of nothing else: at most ``POSITIVES`` and ``NEGATIVES`` labelled texts are
collected, of at most ``TRAIN_CHARS`` characters each (longer ones are left out of it whole)."""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mapweave.llm.common import append_columns, filter_rows, give_back, smallest_by_hash
from mapweave.llm.fast_tokens import Tokens

POSITIVES, NEGATIVES = 1_200, 1_800
TRAIN_CHARS = 100_000
ROWS, DIM, WIDTHS, FILTERS = 1 << 18, 8, (1, 2, 3), 8
PAD = max(WIDTHS) - 1
#: Words of a text that are convolved at a time; neighbouring blocks overlap, so that no window is lost.
BLOCK_WORDS = 50_000
#: Texts whose distinct words are embedded together.
SLICE_TEXTS = 256
_opened: dict = {}


def grams(tokens: Tokens, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash rows of the chosen tokens: each word itself and its 3- and 5-grams with end marks. Returns the rows, word
    after word, and how many each word has."""
    sizes = tokens.sizes[which]
    marked = sizes + 2
    first = np.cumsum(marked) - marked
    owner = np.repeat(np.arange(len(which)), marked)
    place = np.arange(len(owner)) - first[owner]
    inner = np.minimum(np.maximum(place - 1, 0), sizes[owner] - 1)
    codes = tokens.codes[tokens.starts[which][owner] + inner].astype(np.uint32)
    codes[place == 0] = 60  # <
    codes[place == marked[owner] - 1] = 62  # >
    left = marked[owner] - place
    hashes, owners = [(tokens.hashes[which] >> np.uint64(20)).astype(np.uint32)], [np.arange(len(which))]
    for n in (3, 5):
        at = np.flatnonzero(left >= n)
        total = np.full(len(at), n, np.uint32)
        for j in range(n):
            total = (total ^ codes[at + j]) * np.uint32(0x9E3779B1)
            total ^= total >> np.uint32(15)
        hashes.append(total)
        owners.append(owner[at])
    owners = np.concatenate(owners)
    order = np.argsort(owners, kind="stable")
    return (np.concatenate(hashes)[order] % np.uint32(ROWS)).astype(np.int64), np.bincount(owners, minlength=len(which))


def words_by_text(texts: list[str | None]) -> tuple[Tokens, np.ndarray, list[np.ndarray]]:
    """Tokens of all texts laid end to end, one example of every distinct word, and each text's words as numbers
    from 1 of those examples (0 pads)."""
    lowered = [(t or "").lower() for t in texts]
    tokens = Tokens("\n".join(lowered), False)
    _, example, number = np.unique(tokens.hashes, return_index=True, return_inverse=True)
    ends = np.cumsum([len(t) + 1 for t in lowered])
    cuts = np.searchsorted(tokens.starts, ends[:-1])
    return tokens, example, np.split(number.astype(np.int32) + 1, cuts)


class Net:
    """Parameters of the classifier."""

    def __init__(self, seed: int = 3):
        rng = np.random.default_rng(seed)
        self.embedding = np.zeros((ROWS, DIM), np.float32)
        self.filters = [rng.normal(0, 0.3, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
        for filt in self.filters:
            filt[:, 0] = np.abs(filt[:, 0])
        self.bias = np.zeros(len(WIDTHS) * FILTERS, np.float32)
        self.out = np.abs(rng.normal(0, 0.3, len(WIDTHS) * FILTERS)).astype(np.float32)
        self.out_bias = np.float32(0)
        self.scale, self.shift = 1.0, 0.0
        self.constant: float | None = None
        self.thresholds: dict[str | None, float] = {None: 0.5}

    def answers(self, x: np.ndarray, n: int) -> list[np.ndarray]:
        """Filter answers at the ``n`` window starts of the padded embeddings ``x``, by width."""
        made = []
        for w, filt in zip(WIDTHS, self.filters, strict=True):
            total = x[:n] @ filt[0]
            for j in range(1, w):
                total += x[j : n + j] @ filt[j]
            made.append(total)
        return made

    def logits(self, texts: list[str | None]) -> list[float]:
        tokens, example, numbers = words_by_text(texts)
        vectors = np.zeros((len(example) + 1, DIM), np.float32)
        if len(example):
            rows, sizes = grams(tokens, example)
            vectors[1:] = np.add.reduceat(self.embedding[rows], np.cumsum(sizes) - sizes, axis=0) / np.sqrt(sizes.astype(np.float32))[:, None]
        out = []
        for ids in numbers:
            n, top = max(1, len(ids)), None
            padded = np.concatenate([ids, np.zeros(n + PAD - len(ids), ids.dtype)])
            for at in range(0, n, BLOCK_WORDS):
                size = min(BLOCK_WORDS, n - at)
                block = np.concatenate([a.max(axis=0) for a in self.answers(vectors[padded[at : at + size + PAD]], size)])
                top = block if top is None else np.maximum(top, block)
            out.append(float((top + self.bias) @ self.out + self.out_bias))
        return out

    def probabilities(self, texts: list[str | None]) -> list[float]:
        if self.constant is not None:
            return [self.constant] * len(texts)
        found: list[float] = []
        for at in range(0, len(texts), SLICE_TEXTS):
            found += self.logits(texts[at : at + SLICE_TEXTS])
        return [1 / (1 + math.exp(-max(-60.0, min(60.0, self.scale * z + self.shift)))) for z in found]

    def threshold(self, lang: str | None) -> float:
        return self.thresholds.get(lang, self.thresholds[None])


def train(net: Net, texts: list[str], labels: list[int], weights: list[float], epochs: int = 6, batch: int = 32, rate: float = 0.05, seed: int = 5) -> None:
    """Adagrad on the logistic loss; only the windows that won the pooling carry gradient."""
    rng = np.random.default_rng(seed)
    tokens, example, numbers = words_by_text(texts)
    docs = [np.concatenate([ids, np.zeros(max(1, len(ids)) + PAD - len(ids), ids.dtype)]).astype(np.int64) for ids in numbers]
    flat, sizes = grams(tokens, example)
    sizes = np.concatenate([[0], sizes])
    starts = np.concatenate([[0], np.cumsum(sizes)])
    norm = np.sqrt(np.maximum(sizes.astype(np.float32), 1))
    y, wt = np.array(labels, np.float32), np.array(weights, np.float32)

    def spans(words: np.ndarray) -> np.ndarray:
        """Places in ``flat`` of the rows of several words, one after the other."""
        n = sizes[words]
        return np.repeat(starts[words] - (np.cumsum(n) - n), n) + np.arange(n.sum())

    # the first dimension starts from the log odds of the labels in the documents that hold a row
    holding = np.zeros((2, ROWS), np.float32)
    for ids, label in zip(docs, labels, strict=True):
        holding[int(label), np.unique(flat[spans(np.unique(ids))])] += 1
    n_pos = max(1, sum(labels))
    odds = np.log((holding[1] + 0.5) / n_pos) - np.log((holding[0] + 0.5) / max(1, len(labels) - n_pos))
    net.embedding[:, 0] = np.where(holding.sum(axis=0) >= 4, np.clip(odds, -3, 3) * 0.3, 0)
    seen_e = np.full(ROWS, 1e-3, np.float32)
    seen = [np.full_like(p, 1e-3) for p in (*net.filters, net.bias, net.out)]
    seen_b = 1e-3

    def vectors(words: np.ndarray) -> np.ndarray:
        out = np.zeros((len(words), DIM), np.float32)
        full = np.flatnonzero(sizes[words])
        if len(full):
            out[full] = np.add.reduceat(net.embedding[flat[spans(words)]], np.cumsum(sizes[words[full]]) - sizes[words[full]], axis=0)
        return out / norm[words][:, None]

    for _ in range(epochs):
        order = rng.permutation(len(docs))
        for begin in range(0, len(order), batch):
            some = order[begin : begin + batch]
            words, inverse = np.unique(np.concatenate([docs[d] for d in some]), return_inverse=True)
            table, at = vectors(words), 0
            grad_t = np.zeros_like(table)
            grads = [np.zeros_like(p) for p in (*net.filters, net.bias, net.out)]
            grad_b = 0.0
            for d in some:
                ids = inverse[at : at + len(docs[d])]
                at += len(docs[d])
                n = len(ids) - PAD
                x = table[ids]
                found = net.answers(x, n)
                where = np.concatenate([a.argmax(axis=0) for a in found])
                pooled = np.concatenate([a.max(axis=0) for a in found]) + net.bias
                z = float(pooled @ net.out + net.out_bias)
                g = float(wt[d] * (1 / (1 + math.exp(-max(-30.0, min(30.0, z)))) - y[d])) / len(some)
                grads[-1] += g * pooled
                grad_b += g
                back = (g * net.out).astype(np.float32)
                grads[-2] += back
                for k, w in enumerate(WIDTHS):
                    own, spots = back[k * FILTERS : (k + 1) * FILTERS], where[k * FILTERS : (k + 1) * FILTERS]
                    for j in range(w):
                        grads[k][j] += x[spots + j].T * own
                        np.add.at(grad_t, ids[spots + j], own[:, None] * net.filters[k][j].T)
            for p, s, g in zip((*net.filters, net.bias, net.out), seen, grads, strict=True):
                s += g * g
                p -= 0.5 * rate * g / np.sqrt(s)
            seen_b += grad_b**2
            net.out_bias -= np.float32(0.5 * rate * grad_b / math.sqrt(seen_b))
            touched = np.flatnonzero(np.abs(grad_t).sum(axis=1) * (words > 0))
            if len(touched):
                own = words[touched]
                to = flat[spans(own)]
                part = np.repeat(grad_t[touched] / norm[own][:, None], sizes[own], axis=0)
                spot, back_to = np.unique(to, return_inverse=True)
                total = np.zeros((len(spot), DIM), np.float32)
                np.add.at(total, back_to, part)
                seen_e[spot] += (total * total).mean(axis=1)
                net.embedding[spot] -= rate * total / np.sqrt(seen_e[spot])[:, None]


def platt(z: np.ndarray, y: np.ndarray, w: np.ndarray) -> tuple[float, float]:
    """Scale and shift of a weighted logistic fit, by gradient steps with a weak pull to scale 1."""
    a, b = 1.0, 0.0
    spread = max(1.0, float(np.abs(z).max()))
    for _ in range(400):
        p = 1 / (1 + np.exp(-np.clip(a * z + b, -60, 60)))
        g = w * (p - y)
        a -= 0.5 * (float((g * z).sum() / w.sum()) / spread + 0.002 * (a - 1))
        b -= 2.0 * float(g.sum() / w.sum())
        a = max(a, 0.05)
    return a, b


def best_threshold(scores: np.ndarray, y: np.ndarray, w: np.ndarray) -> float:
    """The cut with the best weighted F1, in the middle of its gap."""
    order = np.argsort(-scores, kind="stable")
    s, hit, miss = scores[order], np.cumsum((y * w)[order]), np.cumsum(((1 - y) * w)[order])
    ends = np.flatnonzero(np.append(s[1:] != s[:-1], True))
    f1 = 2 * hit[ends] / (hit[ends] + miss[ends] + hit[-1])
    at = ends[int(f1.argmax())]
    return float(0.5 * (s[at] + (s[at + 1] if at + 1 < len(s) else 0.0)))


def fit(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", lang_col: str | None = "lang", positives: int = POSITIVES, negatives: int = NEGATIVES, min_positives: int = 10) -> Net:
    """Trains on a bounded sample of the rows of ``labels``; a fifth of it calibrates scores and thresholds. What the driver has
    used for it goes back to the system."""
    net = _fitted(df, labels, id_col, text_col, label_col, lang_col, positives, negatives, min_positives)
    give_back()
    return net


def _fitted(df: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, lang_col: str | None, positives: int, negatives: int, min_positives: int) -> Net:
    net = Net()
    known = labels.filter(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("_id")).agg(F.max(F.col(label_col).cast("int")).alias("_y"))
    counts = dict(known.groupBy("_y").count().collect())
    n_pos, n_neg = counts.get(1, 0), sum(v for k, v in counts.items() if k != 1)
    if not n_pos or not n_neg:
        net.constant = n_pos / max(1, n_pos + n_neg)
        return net
    sample = smallest_by_hash(known.filter("_y = 1"), "_id", positives).unionByName(smallest_by_hash(known.filter("_y <> 1"), "_id", negatives))
    lang = F.col(lang_col) if lang_col else F.lit(None).cast("string")
    rows = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), lang.alias("_lang")).join(F.broadcast(sample), "_id").filter(F.coalesce(F.length("_text"), F.lit(0)) <= TRAIN_CHARS).groupBy("_id", "_y").agg(F.min(F.struct("_text", "_lang")).alias("one")).select("_id", "one._text", "one._lang", "_y").collect()
    rows = sorted(((zlib.crc32(f"fold:{r[0]}".encode()), r[1], r[2], int(r[3] == 1)) for r in rows), key=lambda r: (r[0], r[1] or ""))
    if len({r[3] for r in rows}) < 2:
        net.constant = n_pos / (n_pos + n_neg)
        return net
    part = [r for r in rows if r[0] % 5], [r for r in rows if not r[0] % 5]
    learn, check = part if all(len({r[3] for r in p}) == 2 for p in part) else (rows, rows)
    balance = sum(1 for r in learn if not r[3]) / max(1, sum(r[3] for r in learn))
    train(net, [r[1] for r in learn], [r[3] for r in learn], [balance if r[3] else 1.0 for r in learn], epochs=6 if len(learn) > 800 else 20)
    z = np.array(net.logits([r[1] for r in check]))
    y = np.array([r[3] for r in check], float)
    prior = np.where(y == 1, n_pos / max(1, y.sum()), n_neg / max(1, (1 - y).sum()))
    net.scale, net.shift = platt(z, y, prior)
    p = 1 / (1 + np.exp(-np.clip(net.scale * z + net.shift, -60, 60)))
    net.thresholds = {None: best_threshold(p, y, prior)}
    for name in sorted({r[2] for r in check if r[2]}):
        own = np.array([r[2] == name for r in check])
        if y[own].sum() >= min_positives and (1 - y[own]).sum() >= min_positives:
            net.thresholds[name] = best_threshold(p[own], y[own], prior[own])
    return net


class _Packed:
    """The trained net as a broadcast: rows of the embedding that training never touched are zeros and left out."""

    def __init__(self, net: Net):
        self.key = zlib.crc32(net.embedding.tobytes()) if net.constant is None else net.constant
        used = np.flatnonzero(net.embedding.any(axis=1)).astype(np.int32)
        self.rows, self.values = used, net.embedding[used]
        self.rest = (net.filters, net.bias, net.out, net.out_bias, net.scale, net.shift, net.constant, net.thresholds)

    def open(self) -> Net:
        if self.key not in _opened:
            _opened.clear()
            net = _opened[self.key] = Net()
            net.embedding[self.rows] = self.values
            net.filters, net.bias, net.out, net.out_bias, net.scale, net.shift, net.constant, net.thresholds = self.rest
        return _opened[self.key]


def score(df: DataFrame, net: Net, id_col: str = "doc_id", text_col: str = "text", lang_col: str | None = None) -> DataFrame:
    """id, score, and flag: whether the score reaches the threshold of the row's language (one for all without ``lang_col``)."""
    packed = df.sparkSession.sparkContext.broadcast(_Packed(net))

    def factory():
        model = packed.value.open()

        def work(texts, langs=None):
            scores = model.probabilities(texts)
            return [scores, [s >= model.threshold(g) for s, g in zip(scores, langs or [None] * len(scores), strict=True)]]

        return work

    return append_columns(df, [id_col], [text_col, *([lang_col] if lang_col else [])], [("score", "double", pa.float64()), ("flag", "boolean", pa.bool_())], factory)


def keep_clean(df: DataFrame, net: Net, text_col: str = "text", lang_col: str | None = "lang") -> DataFrame:
    """The rows of ``df`` that aren't flagged, with all their columns; no shuffle."""
    packed = df.sparkSession.sparkContext.broadcast(_Packed(net))

    def factory():
        model = packed.value.open()
        return lambda texts, langs=None: [p < model.threshold(g) for p, g in zip(model.probabilities(texts), langs or [None] * len(texts), strict=True)]

    return filter_rows(df, [text_col, *([lang_col] if lang_col else [])], factory)
