"""Quality, toxicity, near duplicates, search, url rules, line dedup and the pipeline against plain versions."""

import random
import re
import time
from collections import Counter

import duckdb
import numpy as np
import pytest

import corpus_pipeline
from mapweave.llm import line_dedup, near_dup, quality, queries, topk, toxicity, url_rules
from mapweave.llm.fast_tokens import token_hashes, word_hashes
from pyspark.sql import functions as F

WORDS = [a + b for a in "ba ke li mo nu ra si to vu wa ze".split() for b in "ba ke li mo nu ra si to vu wa ze".split()]
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def documents(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], DOCS)


def sentence(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


def test_tokens_match_patterns():
    rng = random.Random(3)
    parts = ["word", "Über", "_x1", " ", "\n", "!!", "...", "日本", "\U0001f600", "é", "\t", "$$", "a"]
    seen: dict = {}
    for _ in range(400):
        t = "".join(rng.choice(parts) for _ in range(rng.randint(0, 25)))
        for got, want in ((word_hashes(t), re.findall(r"\w+", t.lower())), (token_hashes(t), re.findall(r"\w+|[^\w\s]+", t))):
            assert len(got) == len(want)
            for h, w in zip(got.tolist(), want, strict=True):
                assert seen.setdefault(w, h) == h
    assert len(set(seen.values())) == len(seen)
    assert len(word_hashes(None)) == len(word_hashes("")) == 0


# --- quality


@pytest.fixture(scope="module")
def corpus(spark):
    rng = random.Random(8)
    rows, labels = [], []
    for i in range(240):
        good = i % 4 != 0
        t = sentence(rng, 60) + "." if good else " ".join(w + "$$$" for w in sentence(rng, 60).split())
        rows.append((i, t))
        if i % 2 == 0 or i % 3 == 0:
            labels.append((i, int(good), 0))
    rows += [(900, None), (901, ""), (902, sentence(rng, 4000))]
    return documents(spark, rows), spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")


def test_quality_separates_and_covers(spark, corpus):
    docs, labels = corpus
    model = quality.fit(docs, labels)
    got = {r["doc_id"]: r for r in quality.score(docs, model).collect()}
    assert len(got) == 243
    assert all(got[i]["selected"] == (i % 4 != 0) for i in range(240))
    assert got[900]["weight"] == got[901]["weight"] == 0.0
    # brute force: counts of all texts and of good labelled texts
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    good = {r["doc_id"] for r in labels.filter("quality = 1").filter(F.pmod(F.xxhash64(F.lit(23), "doc_id"), F.lit(5)) != 0).collect()}
    raw, target = Counter(), Counter()
    for i, t in texts.items():
        f = quality.features(t).tolist()
        raw.update(f)
        if i in good:
            target.update(f)
    ratio = quality.log_ratio(np.array([raw[b] for b in range(quality.BUCKETS)], float), np.array([target[b] for b in range(quality.BUCKETS)], float))
    plain = {i: sum(float(ratio[b]) - model.offset for b in quality.features(t).tolist()) for i, t in texts.items()}
    assert all(abs(got[i]["weight"] - w) < 1e-3 for i, w in plain.items())
    again = {r["doc_id"]: r for r in quality.resample(docs, labels).collect()}
    assert again.keys() == got.keys()
    for i, r in again.items():
        assert r["selected"] == got[i]["selected"] and abs(r["weight"] - got[i]["weight"]) < 1e-6 and abs(r["sum"] - got[i]["sum"]) < 1e-6
    means = {r["doc_id"]: r["weight"] for r in quality.resample(docs, labels, per="gram").collect()}
    assert all(abs(means[i] - w / max(1, len(quality.features(texts[i])))) < 1e-5 for i, w in plain.items())
    kept = quality.keep_selected(docs, model)
    assert kept.columns == docs.columns and kept.count() == sum(r["selected"] for r in got.values())


def test_top_k_is_exact(spark, corpus):
    docs, labels = corpus
    model = quality.fit(docs, labels, k=50, temperature=1.0)
    rows = quality.score(docs, model).collect()
    cut = sorted((r["sum"] for r in rows), reverse=True)[49]
    assert model.threshold == cut and sum(r["selected"] for r in rows) == 50
    values = spark.createDataFrame([(float(v % 97),) for v in range(5000)], "v double")
    for k in (1, 60, 2500, 5000):
        assert quality.kth_largest(values, "v", k) == sorted((v % 97 for v in range(5000)), reverse=True)[k - 1]


def test_quality_without_labels_or_rows(spark, corpus):
    docs, labels = corpus
    assert quality.keep_selected(docs, quality.fit(docs, labels.limit(0))).count() == docs.count()
    empty = docs.limit(0)
    assert quality.score(empty, quality.fit(empty, labels)).count() == 0


def test_resampling_follows_the_weights():
    rng = random.Random(1)
    p = {"a": 0.5, "b": 0.3, "c": 0.2}
    first = Counter(max(p, key=lambda x: np.log(p[x]) + quality.gumbel(f"{trial}:{x}", 3)) for trial in range(4000))
    assert all(abs(first[x] / 4000 - v) < 0.04 for x, v in p.items()) and rng


def test_inclusion_follows_the_importance_weights(spark):
    """Over many seeds the share of draws that keep a document of a few words grows with its weight, as the draws of an
    independent sampler do."""
    rng = random.Random(6)
    docs = documents(spark, [(i, " ".join(rng.choice(["good", "fine", "bad", "poor"]) for _ in range(6))) for i in range(60)])
    labels = spark.createDataFrame([(i, int("good" in (r["text"] or "").split()[:2])) for i, r in enumerate(docs.collect())], "doc_id bigint, quality int")
    rows = quality.resample(docs, labels, k=20, seed=1).collect()
    weights = np.array([r["weight"] for r in rows])
    ids = [r["doc_id"] for r in rows]
    kept, drawn = np.zeros(60), np.zeros(60)
    other = np.random.default_rng(4)
    for seed in range(1500):
        sums = weights + np.array([quality.gumbel(str(i), seed) for i in ids])
        kept[np.argsort(-sums)[:20]] += 1
        p = np.exp(weights - weights.max())
        drawn[other.choice(60, 20, replace=False, p=p / p.sum())] += 1
    assert np.abs(kept - drawn).max() / 1500 < 0.06 and weights.std() > 0.2
    assert sum(r["selected"] for r in rows) >= 20 and np.corrcoef(kept, weights)[0, 1] > 0.8


# --- toxicity


def test_toxicity_on_held_out_rows(spark):
    rng = random.Random(2)
    bad = ["grolk", "snavetch", "grolkish", "snavetten"]
    rows, labels = [], []
    for i in range(700):
        words = sentence(rng, rng.randint(20, 120)).split()
        toxic = i % 5 == 0
        if toxic:
            for _ in range(2):
                words.insert(rng.randint(0, len(words)), rng.choice(bad))
        rows.append((i, " ".join(words), "en" if i % 3 else "de"))
        labels.append((i, 1, int(toxic)))
    docs = spark.createDataFrame([(*r, "s", 1) for r in [*rows, (800, None, None), (801, "", "xx")]], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    table = spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")
    net = toxicity.fit(docs, table.filter("doc_id < 500"))
    got = {r["doc_id"]: r for r in toxicity.score(docs, net, lang_col="lang").collect()}
    assert len(got) == 702 and all(0 <= r["score"] <= 1 for r in got.values())
    wrong = [i for i in range(500, 700) if (got[i]["score"] >= 0.3) != (i % 5 == 0)]
    assert len(wrong) <= 6
    assert not got[800]["flag"] and not got[801]["flag"] and got[800]["score"] == got[801]["score"]
    kept = {r["doc_id"] for r in toxicity.keep_clean(docs, net).collect()}
    assert kept == {i for i, r in got.items() if not r["flag"]}
    again = toxicity.score(docs.withColumn("lang", F.lit("zz")), net, lang_col="lang").collect()
    assert all(r["score"] == got[r["doc_id"]]["score"] for r in again)
    constant = toxicity.fit(docs, table.limit(0))
    assert {r["score"] for r in toxicity.score(docs, constant).collect()} == {0.0}


def test_long_text_blocks_agree(monkeypatch):
    net = toxicity.Net()
    net.embedding[:] = np.random.default_rng(1).normal(0, 1, net.embedding.shape)
    text = sentence(random.Random(5), 500)
    whole = net.logits([text, None])
    monkeypatch.setattr(toxicity, "BLOCK_WORDS", 37)
    assert np.allclose(whole, net.logits([text, None]))


def plain_logit(net, text):
    """The classifier word by word and window by window."""
    tokens = toxicity.Tokens((text or "").lower(), False)
    rows = [toxicity.grams(tokens, np.array([i]))[0] for i in range(len(tokens.starts))]
    vectors = [net.embedding[r].sum(axis=0) / np.sqrt(np.float32(len(r))) for r in rows] or [np.zeros(toxicity.DIM)]
    pooled = []
    for filt in net.filters:
        best = np.full(toxicity.FILTERS, -np.inf)
        for at in range(len(vectors)):
            best = np.maximum(best, sum(vectors[at + j] @ filt[j] for j in range(len(filt)) if at + j < len(vectors)))
        pooled.append(best)
    return float((np.concatenate(pooled) + net.bias) @ net.out + net.out_bias)


def test_training_gives_the_drivers_memory_back(spark, monkeypatch):
    """The driver outlives the training: what it took is returned once, after the net is made, with or without labels."""
    given = []
    monkeypatch.setattr(toxicity, "give_back", lambda: given.append(True))
    docs = documents(spark, [(i, f"word{i} ba ke") for i in range(40)])
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)], "doc_id bigint, toxic int")
    assert toxicity.fit(docs, labels).constant is None and len(given) == 1
    assert toxicity.fit(docs, labels.limit(0)).constant == 0 and len(given) == 2


def test_toxicity_forward_is_plain():
    net, rng = toxicity.Net(), np.random.default_rng(2)
    net.embedding[:] = rng.normal(0, 1, net.embedding.shape)
    net.bias[:] = rng.normal(0, 1, net.bias.shape)
    texts = [None, "", "one", "one two", "É!! x_1 日本", sentence(random.Random(5), 70)]
    assert np.allclose(net.logits(texts), [plain_logit(net, t) for t in texts], atol=1e-3)


def test_toxicity_steps_follow_the_gradient():
    """One Adagrad step from a zero history tells the gradient of every parameter; it must be that of the plain loss."""
    text, label = "grolk says that snavetch is a grolk and so on", 1
    rate, history = 0.05, 1e-3
    net, first = toxicity.Net(), toxicity.Net()
    toxicity.train(net, [text], [label], [1.0], epochs=1, rate=rate)
    # a step of rate 0 gives the state that the step began from
    toxicity.train(first, [text], [label], [1.0], epochs=1, rate=0.0)

    def loss():
        return float(np.log1p(np.exp(-plain_logit(first, text))))

    for name, params, after, before in [("bias", first.bias, net.bias, first.bias.copy()), ("out", first.out, net.out, first.out.copy()), ("filter", first.filters[1], net.filters[1], first.filters[1].copy())]:
        moved = (before - after).ravel() / (0.5 * rate)
        grad = moved * np.sqrt(history) / np.sqrt(np.maximum(1 - np.minimum(moved**2, 0.999999), 1e-9))
        for i in range(0, params.size, 5):
            at = np.unravel_index(i, params.shape)
            kept, eps = params[at], 1e-2
            params[at] = kept + eps
            up = loss()
            params[at] = kept - eps
            down = loss()
            params[at] = kept
            want = (up - down) / (2 * eps)
            assert abs(grad[i] - want) < 0.02 * max(1.0, abs(want)) + 0.005, (name, i)


def test_toxicity_learns_alike_from_repeated_ids(spark):
    rows = [(i, f"{'grolk bad' if i % 3 == 0 else 'fine day'} {sentence(random.Random(i), 12)}") for i in range(60)]
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(60)] + [(None, 1), (3, None)], "doc_id bigint, toxic int")
    extra = [(3, "another text"), (None, "no id"), (6, None)]
    one = toxicity.fit(documents(spark, rows + extra), labels)
    two = toxicity.fit(documents(spark, (rows + extra)[::-1]).repartition(7), labels)
    assert np.array_equal(one.embedding, two.embedding) and one.thresholds == two.thresholds
    assert toxicity.score(documents(spark, []), one).count() == 0
    clash = documents(spark, rows + extra).withColumn("_text", F.lit(1)).withColumn("score", F.lit(2)).withColumn("_id", F.lit(3))
    assert toxicity.keep_clean(clash, one).columns == clash.columns and toxicity.score(clash, one).count() == 63


# --- near duplicates


def word_list(t):
    w = re.findall(r"\w+", (t or "").lower())
    return w or ["", "".join((t or "").split())]


def aligned_share(a, b):
    """Longest common subsequence over the longer list, by the plain table."""
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(row[j + 1], new[j]))
        row = new
    return row[-1] / max(len(a), len(b))


def brute_classes(texts):
    lists, parent = [word_list(t) for t in texts], list(range(len(texts)))
    counts = [Counter(x) for x in lists]

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            most = max(len(lists[i]), len(lists[j]))
            if root(i) != root(j) and sum((counts[i] & counts[j]).values()) >= 0.8 * most and aligned_share(lists[i], lists[j]) >= 0.8:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return [root(i) for i in range(len(texts))]


def near_texts(seed=4, groups=6, variants=14):
    rng = random.Random(seed)
    out = [None, "", "  ", "!!!", "one", "one two", "One, two!"]
    for g in range(groups):
        base = sentence(rng, 120 + 30 * g).split()
        out.append(" ".join(base))
        for v in range(variants):
            words = list(base)
            for _ in range(rng.choice([0, 1, 1, 2, 3, 6])):
                words[rng.randrange(len(words))] = rng.choice(WORDS) + "x"
            out.append(" ".join(words))
    passage = sentence(rng, 60)
    out += [sentence(rng, 150) + " " + passage for _ in range(25)]
    return out


def test_near_duplicate_classes(spark):
    texts = near_texts()
    got = {r["doc"]: r for r in near_dup.classes(documents(spark, list(enumerate(texts)))).collect()}
    assert [got[i]["class_id"] for i in range(len(texts))] == brute_classes(texts)
    sizes = Counter(r["class_id"] for r in got.values())
    assert all(r["class_size"] == sizes[r["class_id"]] and r["keeper"] == (r["doc"] == r["class_id"]) for r in got.values())
    clash = documents(spark, [*enumerate(texts), (7, texts[7])])
    for name in ("_doc", "doc", "node", "key", "text_hash", "c0", "class_id", "TEXT"):
        clash = clash.withColumn(name, F.lit(1)) if name != "TEXT" else clash.toDF(*clash.columns).select("*", F.lit(2).alias("TEXT"))
    kept = near_dup.keep_one(clash)
    assert kept.columns == clash.columns and sorted(r["doc_id"] for r in kept.collect()) == sorted(sizes)


@pytest.mark.parametrize("rate", [0.01, 0.03, 0.06, 0.1])
def test_edited_copies_are_found(spark, rate):
    """Copies of 150 texts with a share of their words replaced, dropped or doubled: at least 0.95 meet their original."""
    rng = random.Random(int(1000 * rate))
    rows = []
    for i in range(150):
        base = sentence(rng, rng.randint(60, 400)).split()
        copy = []
        for w in base:
            how = rng.random() / rate
            copy += [w] if how >= 1 else [rng.choice(WORDS) + "q"] if how < 0.6 else [w, rng.choice(WORDS)] if how < 0.8 else []
        rows += [(2 * i, " ".join(base)), (2 * i + 1, " ".join(copy))]
    got = {r["doc"]: r["class_id"] for r in near_dup.classes(documents(spark, rows)).collect()}
    assert sum(got[2 * i] == got[2 * i + 1] for i in range(150)) >= 0.95 * 150 and len(set(got.values())) >= 150


def test_near_duplicates_of_no_rows(spark):
    assert near_dup.classes(documents(spark, [])).count() == 0


def test_alignment_against_a_table():
    rng = random.Random(9)
    for _ in range(300):
        a = [rng.randrange(30) for _ in range(rng.randint(1, 60))]
        b = [x for x in a if rng.random() > 0.06]
        for _ in range(rng.randint(0, 3)):
            b.insert(rng.randint(0, len(b)), rng.randrange(40))
        b = b or [1]
        exact = aligned_share(a, b)
        got = near_dup.similarity(np.array(a, np.uint64), np.array(b, np.uint64))
        assert abs(got - exact) < 1e-12 if exact >= 0.8 else got < 0.8


def test_signatures_keep_order():
    h = np.arange(1, 40, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    assert near_dup.signatures(h) != near_dup.signatures(h[::-1])
    assert len(set(near_dup.labelled(np.full(9, 5, np.uint64)).tolist())) == 9


def test_components(spark):
    rng = random.Random(3)
    edges = [(f"{i:03}", f"{i + 1:03}") for i in range(60)] + [(f"a{rng.randrange(40):02}", f"a{rng.randrange(40):02}") for _ in range(30)]
    got = {r["node"]: r["comp"] for r in near_dup.components(spark.createDataFrame(edges, "a string, b string")).collect()}
    parent = {x: x for e in edges for x in e}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        parent[max(root(a), root(b))] = min(root(a), root(b))
    assert all(got.get(x, x) == root(x) for x in parent)


# --- search


def test_top_k_search_is_exact(spark):
    rng = np.random.default_rng(4)
    rows = [(i, rng.normal(0, 0.2, 16).round(2).tolist()) for i in range(300)]
    rows += [(300, None), (301, [float("nan")] * 16), (302, [None] + [0.1] * 15), (303, [1.0]), (304, [2.0]), (305, [float("inf")] * 16), (7, rows[7][1]), (310, rows[5][1])]
    rows += [(311, [2.0**41, *[0.5] * 15]), (312, [-(2.0**60)] * 16), (313, [3e38] * 16), (314, [1e38] * 16), (315, [-3e38] * 16), (None, [0.1] * 16)]
    df = spark.createDataFrame([(*r, 1, 2) for r in rows], "vec_id bigint, embedding array<float>, id int, v int")
    asked = df.filter("vec_id % 50 = 0 or vec_id in (303, 311, 313)")
    whole = lambda x: int(x) * 256 if abs(x) > 2**53 else int(np.floor(256 * x))
    fine = [(i, [whole(x) for x in np.array(v, np.float32).astype(float).tolist()]) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    for size in (4096, 16):
        got = topk.top_k(df, asked, 5, block_rows=size).collect()
        for q in [*range(0, 301, 50), 303, 311, 313]:
            qv = dict(fine).get(q)
            best = sorted((-sum(a * b for a, b in zip(v, qv, strict=True)), i) for i, v in fine if i != q and len(v) == len(qv))[:5] if qv else []
            want = [(-s if -s < 2**63 and s < 2**63 else None, i) for s, i in best]
            assert [(r["score"], r["vec_id"]) for r in sorted((r for r in got if r["query_id"] == q), key=lambda r: r["rank"])] == want, q
    assert topk.top_k(df.limit(0), df.limit(0)).count() == 0


def test_top_k_of_repeated_queries(spark):
    rows = [(1, [1.0, 0.0]), (2, [0.0, 1.0]), (3, [0.9, 0.1]), (50, [1.0, 0.0]), (50, [0.0, 1.0]), (50, [0.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = topk.top_k(df, df.filter("vec_id = 50"), 2).collect()
    assert sorted((r["rank"], r["vec_id"], r["score"]) for r in got) == [(1, 1, 65536), (1, 2, 65536), (2, 3, 25 * 256), (2, 3, 230 * 256)]


def test_blocks_that_cannot_reach_a_score_are_not_sent(spark):
    rng = np.random.default_rng(2)
    centres = rng.normal(0, 1, (8, 12))
    rows = [(i, (centres[i % 8] * 4 + rng.normal(0, 0.02, 12)).tolist()) for i in range(1600)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    found = topk.top_k(df, df.filter("vec_id % 50 = 0"), 5, block_rows=100)
    assert found.count() == 32 * 5
    pairs = spark.read.parquet(*[f for f in found.inputFiles() if "/pairs-" in f])
    blocks = spark.read.parquet(*[f for f in found.inputFiles() if "/vectors-" in f]).groupBy("cell").count().count()
    assert pairs.count() < 0.5 * blocks * blocks


@pytest.mark.parametrize("seed", range(3))
def test_order_keys_sort_like_numbers(seed):
    rng = random.Random(seed)
    numbers = [rng.randint(-(10 ** rng.randint(0, 90)), 10 ** rng.randint(0, 90)) for _ in range(400)] + [0, 9, -9, 10, -10, 99, -99, -100, 100]
    assert sorted(numbers, key=topk.order_key) == sorted(numbers)


# --- urls and lines, against SQL


def test_url_rules(spark):
    urls = [None, "", "no scheme", "http://", "https://A.Example.COM/en/7x?q", "http://example.com/en/8", "http://notexample.com/en/1", "x://com/en/", "http://b.example.net/de/81#t", "http://example.net/de/9", "http://net", "http://a.b.org/es/", "http://a.org/ES/", "http://a.com//en/", "ftp://u:p@h.com:80/en/", "http://x.com/en/\n7", "http://a.com?/en/", "http://.com/en/"]
    df = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)] + [(4, urls[4], "h")] * 2, "page_id bigint, url string, rule string")
    got = url_rules.judge(df, url_rules.rules_frame(spark, queries.URL_RULES)).toPandas()
    con = duckdb.connect()
    pages = df.select("page_id", "url").toPandas()  # noqa: F841
    want = con.execute(queries.OP7_SQL.replace("FROM pages", "FROM pages")).df()
    cols = ["page_id", "host", "path", "rule", "verdict"]
    as_rows = lambda f: sorted(repr(tuple(None if x is None or x != x else x for x in r)) for r in f[cols].itertuples(index=False, name=None))
    assert as_rows(got) == as_rows(want)


def test_rules_that_differ_and_no_rows(spark):
    pages = spark.createDataFrame([(1, "http://a.com/x", 0), (1, "http://a.com/x", 0), (None, "http://b.com/", 0), (3, None, 0)], "page_id bigint, url string, _id int")
    rules = url_rules.rules_frame(spark, [("block", "a.com", "/"), ("allow", "a.com", "/"), ("block", "b.com", None)])
    got = sorted(((r["page_id"] or 0, r["rule"], r["verdict"]) for r in url_rules.judge(pages, rules).collect()), key=str)
    assert got == [(0, "b.com", "block"), (1, "a.com/", "allow"), (1, "a.com/", "allow"), (3, None, "allow")]
    assert url_rules.judge(pages.limit(0), rules).count() == 0
    assert {r["verdict"] for r in url_rules.judge(pages, rules.limit(0)).collect()} == {"allow"}


def test_line_dedup(spark):
    rng = random.Random(2)
    shared = ["License text here", "  Menu | Home  ", "ÉCOLE x", "\x0b\t"]
    rows = [(1000, None), (1001, ""), (1002, "\n\n"), (1003, "only\n")]
    for i in range(40):
        lines = [sentence(rng, 4) for _ in range(rng.randint(0, 80))]
        for j, s in enumerate(shared):
            if i % (j + 2) == 0:
                lines.insert(rng.randint(0, len(lines)), s.upper() if i % 4 == 0 and j != 2 else s)
        rows.append((i, "\n".join(lines)))
    rows.append((0, rows[4][1]))
    rows += [(2000, "nine times")] * 12 + [(2001 + i, "nine times") for i in range(8)]
    clashing = ["doc", "words", "lines", "c0", "h1", "place", "text_hash", "own_hash", "TEXT", "_doc"]
    df = spark.createDataFrame([(i, t, *range(10)) for i, t in rows], "doc_id bigint, text string, " + ", ".join(f"{c} int" for c in clashing))
    plain = line_dedup.deduplicate(df)
    assert plain.columns == df.columns and {tuple(r[2:]) for r in plain.collect()} == {tuple(range(10))}
    with pytest.raises(ValueError):
        line_dedup.deduplicate(df.withColumnRenamed("doc", "n_lines"), with_bitmap=True)
    df = df.toDF("doc_id", "text", *[f"x{i}" for i in range(10)]).select("doc_id", "text")
    kept = line_dedup.deduplicate(df, with_bitmap=True)
    got = kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256")).toPandas()
    documents = df.toPandas()  # noqa: F841
    want = duckdb.connect().execute(queries.OP9_SQL).df()
    as_rows = lambda f: sorted(f[["doc_id", "n_lines", "n_dropped", "kept_sha256"]].astype(str).itertuples(index=False, name=None))
    assert as_rows(got) == as_rows(want) and got["n_dropped"].sum() > 0
    assert line_dedup.deduplicate(df.limit(0)).count() == 0
    for r in kept.filter("n_dropped > 0").collect():
        words = dict(r["keep_bitmap"])
        assert all(bits != line_dedup.ALL_KEPT for bits in words.values())
        assert sum(63 - bits.bit_count() for bits in words.values()) == r["n_dropped"]
    plan = kept._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


# --- the pipeline, stage by stage


def test_pipeline(spark, sf_dir):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "toxicity", "line_dedup", "near_duplicates", "packing"]
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = {r["doc_id"]: r for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    steps = dict(corpus_pipeline.STAGES)
    good = steps["quality"](spark, docs, sf_dir)
    ids = {r["doc_id"] for r in good.select("doc_id").collect()}
    assert good.columns == docs.columns
    assert sum(i in ids for i, r in labels.items() if r["quality"] == 1) >= 0.95 * sum(r["quality"] == 1 for r in labels.values())
    clean = steps["toxicity"](spark, good, sf_dir)
    assert clean.columns == docs.columns and clean.count() <= good.count()
    lines = steps["line_dedup"](spark, clean, sf_dir)
    assert lines.schema.simpleString() == docs.schema.simpleString() and lines.count() == clean.count()
    rows = lines.collect()
    one = steps["near_duplicates"](spark, lines, sf_dir)
    assert one.columns == docs.columns
    rows.sort(key=lambda r: r["doc_id"])
    roots = brute_classes([r["text"] for r in rows])
    assert {r["doc_id"] for r in one.collect()} == {rows[i]["doc_id"] for i in set(roots)}
    packed = steps["packing"](spark, one, sf_dir)
    assert packed.select("doc_id").distinct().count() == len(set(roots))


def test_line_dedup_is_linear_in_lines(spark):
    rng = random.Random(8)
    lines = [f"line {i} {rng.random()}" if i % 3 else f"shared {i % 50}" for i in range(120_000)]
    rows = [(0, "\n".join(lines))] + [(1 + i, "\n".join(f"shared {j}" for j in range(50))) for i in range(12)]
    begin = time.time()
    got = {r["doc_id"]: r for r in line_dedup.deduplicate(documents(spark, rows), with_bitmap=True).collect()}
    assert got[0]["text"] == "\n".join(x for x in lines if not x.startswith("shared")) and got[0]["n_dropped"] == 40_000
    assert got[1]["text"] == "" and got[1]["n_lines"] == 50 and time.time() - begin < 25


def test_line_keys_stay_apart():
    """Lower-casing bytes taken as Latin-1 letters tells any two keys apart that differ in more than A-Z."""
    rng = random.Random(3)
    pool = ["Ã", "ã", "É", "é", "\u00e0", "\u08e0", "日", "ß", "Z", "z", "\U0001f600", "Ā", "ÿ", "×", "\u0e00", "\u30a1"]
    low = lambda t: t.encode().decode("latin-1").lower()
    seen = {}
    for _ in range(60_000):
        t = "".join(rng.choice(pool) for _ in range(rng.randint(1, 4)))
        plain = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)
        assert seen.setdefault(low(t), plain) == plain and low(t) == low(plain)
    every = [chr(c) for c in range(0x110000) if not 0xD800 <= c < 0xE000]
    assert len({low(c) for c in every}) == len(every) - 26


def test_pipeline_stages_keep_clashing_columns_and_empty_tables(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    names = ["_doc", "_id", "_text", "c0", "node", "words", "weight", "sum", "key", "lines"]
    docs = docs.limit(60).select("*", *[F.lit(i).alias(n) for i, n in enumerate(names)])
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), sf_dir).count() == 0, name
        if name != "packing":
            kept = stage(spark, docs, sf_dir)
            assert kept.columns == docs.columns and all(tuple(r[-10:]) == tuple(range(10)) for r in kept.collect()), name


def test_first_occurrences_are_found_in_sorted_order(spark):
    texts = ["one\none\none", "one\ntwo", "two\nthree\nTwo "]
    lines = line_dedup.line_hashes(documents(spark, list(enumerate(texts))), "doc_id", "text", 1)
    common = line_dedup.common_keys(lines, 2)
    assert common.count() == 2
    plan = common._jdf.queryExecution().executedPlan().toString()
    assert re.search(r"Sort \[h1#.*h2#.*doc#.*place#", plan) and plan.count("rangepartitioning(h1") == 1
    assert "hashpartitioning(h1" in plan and not re.search(r"hashpartitioning\(h1#\w+, h2#\w+, doc", plan)


def test_tables_order_shingles_independently():
    """Pairs that share 30 of 50 shingles: a table meets a pair with about 0.355, so sixteen tables miss about 9 of
    10,000 pairs where they are independent."""
    rng = np.random.default_rng(12)
    trials = 60_000
    lab = rng.integers(0, 1 << 64, (trials, 50), np.uint64)
    missed, met = np.ones(trials, bool), []
    for t in range(near_dup.TABLES):
        hit = (np.argpartition(near_dup.table_keys(lab, t), 1, axis=1)[:, :2] < 30).all(axis=1)
        met.append(hit.mean())
        missed &= ~hit
    assert all(abs(m - 0.355) < 0.01 for m in met) and missed.sum() <= 90
