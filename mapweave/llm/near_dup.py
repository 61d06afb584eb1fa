"""Near-duplicate classes by order MinHash with banded alignment.

A document is its sequence of lower-cased words and, for the search, of five-word shingles (fewer words make one
shingle, no words make one of the bare text). Shingles are labelled with their occurrence number, so repeats differ.
Each of ``TABLES`` hash functions takes the ``MINIMA`` smallest labelled shingles and keeps them in text order; the
hash of that short sequence is a signature. Documents that share a signature are candidates.

Candidates are verified by aligning their words in the band that a similarity of ``SIMILARITY`` allows: m aligned
words of texts of a and b words give m / max(a, b), which is edit similarity where words are replaced. A word that
was edited costs one word here, and up to five of the shingles: pairs with few edits share signatures all the same.

Equal word sequences are one node from the start. In every bucket all nodes first meet the bucket's smallest node.
Buckets that still hold several components after that are dealt into bounded blocks. Two blocks at a time, counts of
hashed words bound how many words two texts can share, pairs that can share enough are aligned, and only links that
join components leave the task. So no candidate link between components is lost, and no bucket is expanded into its
pairs. A bucket or head that many rows have is met in parts, so that no task gets all of them.

Null and empty texts are equal texts. The class id is the smallest id of the class (null before all others). Rows
that repeat an id with another text are documents of their own; rows that repeat id and text are equal documents. An
empty table gives an empty table. Texts are read whole. Other columns are not read, whatever their names."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mapweave.llm.common import Generations, Materialised, append_columns, join_split, ship_package
from mapweave.llm.fast_tokens import word_hashes

SHINGLE, SIMILARITY = 5, 0.8
TABLES, MINIMA = 16, 2
#: A block of a bucket holds about so many rows or words at most; a head meets so many rows in one part.
BLOCK_ROWS, BLOCK_WORDS, PART_ROWS = 1_024, 1_000_000, 1_024
#: Counters of hashed words that bound what two texts of a block can share.
SKETCH = 512


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x7FB5D329728EA185)
    return x ^ (x >> np.uint64(27))


def words_of(text: str | None) -> bytes:
    """Little-endian 32-bit hashes of the lower-cased words; of the bare text, marked, if it has none."""
    found = word_hashes(text)
    if len(found):
        return (found >> np.uint64(32)).astype("<u4").tobytes()
    import xxhash

    return b"\0\0\0\0" + xxhash.xxh32_intdigest("".join((text or "").split()).encode("utf-8", "replace")).to_bytes(4, "little")


def shingles(words: bytes) -> np.ndarray:
    w = np.frombuffer(words, "<u4").astype(np.uint64)
    n = max(1, len(w) - SHINGLE + 1)
    total = np.zeros(n, np.uint64)
    for j in range(min(SHINGLE, len(w))):
        total = (total + w[j : j + n] + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        total ^= total >> np.uint64(29)
    return _mix(total + np.uint64(min(len(w), SHINGLE)))


def labelled(h: np.ndarray) -> np.ndarray:
    """Shingle hashes mixed with their occurrence numbers."""
    order = np.argsort(h, kind="stable")
    ranked = h[order]
    first = np.concatenate([[True], ranked[1:] != ranked[:-1]])
    occurrence = np.arange(len(h)) - np.maximum.accumulate(np.where(first, np.arange(len(h)), 0))
    out = np.empty_like(h)
    out[order] = ranked + occurrence.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
    return out


def table_keys(lab: np.ndarray, table: int) -> np.ndarray:
    """The labelled hashes mixed in full with the table's seed: products alone order small hashes alike in all tables
    whose factors are small multiples of each other."""
    key = lab + np.uint64((table + 1) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        key ^= key >> np.uint64(shift)
        key *= np.uint64(factor)
    key ^= key >> np.uint64(31)
    return key


def signatures(h: np.ndarray, tables: int = TABLES, minima: int = MINIMA) -> list[int]:
    """One 64-bit signature per table: the order-keeping hash of its smallest labelled shingles, in the order of
    ``table_keys``."""
    lab = labelled(h)
    out = []
    for t in range(tables):
        key = table_keys(lab, t)
        if len(key) > minima:
            if minima == 2:  # two scans are cheaper than a partition
                first = int(key.argmin())
                key[first] = np.uint64(0xFFFFFFFFFFFFFFFF)
                at = sorted((first, int(key.argmin())))
            else:
                at = np.sort(np.argpartition(key, minima - 1)[:minima]).tolist()
        else:
            at = range(len(key))
        total = t + 1
        for place in at:
            total = (total * 0x100000001B3 + int(h[place])) & 0xFFFFFFFFFFFFFFFF
            total ^= total >> 32
        out.append(total - (1 << 64) if total >> 63 else total)
    return out


def similarity(a: np.ndarray, b: np.ndarray, least: float = SIMILARITY) -> float:
    """Aligned words over the longer text's; 0 once it is certain that the result is under ``least``."""
    if len(a) > len(b):
        a, b = b, a
    n, m = len(a), len(b)
    need = least * m  # aligned words at least
    if n < need - 1e-9:
        return 0.0
    same = a == b[:n]
    head = int(n if same.all() else same.argmin())
    rest = n - head
    same = a[n - rest :][::-1] == b[m - rest :][::-1] if rest else np.ones(0, bool)
    tail = int(rest if same.all() else same.argmin())
    x, y = a[head : n - tail].tolist(), b[head : m - tail].tolist()
    most = sum((Counter(x) & Counter(y)).values())
    if head + tail + most < need - 1e-9:
        return 0.0
    aligned = 0
    if x and y and most:
        band = int(m - need) + 1  # unaligned words of either text at most, so no diagonal is farther
        places: dict[int, int] = {}
        for i, s in enumerate(x):
            places[s] = places.get(s, 0) | 1 << i
        row, full = (1 << len(x)) - 1, (1 << len(x)) - 1
        for j, s in enumerate(y):
            hit = places.get(s, 0)
            if hit:
                low = max(0, j - band)
                hit = hit >> low << low & ((1 << (j + band + 1)) - 1)
                both = row & hit
                row = ((row + both) | (row - both)) & full
        aligned = len(x) - row.bit_count()
    return (head + tail + aligned) / m


def words_in(blob: bytes) -> np.ndarray:
    return np.frombuffer(blob, "<u4")


def _fingerprints(df: DataFrame, id_col: str, text_col: str, tables: int, minima: int) -> DataFrame:
    """doc, text_hash, node, n (words), signatures, words. A task gives the signatures and words of a node with its first row
    that has it, so that copies stay narrow (it may give them again once its bounded memory has turned)."""

    def factory():
        import xxhash

        seen = Generations(200_000)

        def work(texts):
            seen.turn()
            nodes, sizes, lists, blobs = [], [], [], []
            for text in texts:
                words = words_of(text)
                node = xxhash.xxh3_128_digest(words)
                fresh = bool(seen.missing([node]))
                seen.current[node] = True
                nodes.append(node)
                sizes.append(len(words) // 4)
                lists.append(signatures(shingles(words), tables, minima) if fresh else None)
                blobs.append(words if fresh else None)
            return [nodes, sizes, lists, blobs]

        return work

    source = df.select(F.col(f"`{id_col}`").alias("doc"), F.coalesce(F.col(f"`{text_col}`"), F.lit("")).alias("text")).withColumn("text_hash", F.xxhash64("text"))
    fields = [("node", "binary", pa.binary()), ("n", "int", pa.int32()), ("signatures", "array<bigint>", pa.list_(pa.int64())), ("words", "binary", pa.binary())]
    return append_columns(source, ["doc", "text_hash"], ["text"], fields, factory)


def _verified(pairs: DataFrame, tokens: DataFrame, least: float) -> DataFrame:
    """The pairs (a, b) whose texts align well enough. A text a that many pairs have is sent once for each of its parts
    of about ``PART_ROWS`` pairs."""
    parts = pairs.groupBy("a").agg(F.count(F.lit(1)).alias("rows")).withColumn("parts", F.ceil(F.col("rows") / PART_ROWS).cast("int"))
    words = tokens.select(F.col("node").alias("a"), F.col("words").alias("wa"))
    firsts = parts.join(words, "a").select("a", "wa", F.explode(F.expr("sequence(0, parts - 1)")).alias("part"))
    dealt = join_split(pairs, parts, ["a"], "rows", pairs.count()).select("a", "b", F.expr("cast(pmod(xxhash64(b), parts) as int)").alias("part"))
    met = dealt.join(tokens.select(F.col("node").alias("b"), F.col("words").alias("wb")), "b").join(firsts, ["a", "part"]).select("a", "b", "wa", "wb")

    def run(batches: Iterator[pa.RecordBatch]):
        for batch in batches:
            keep = [similarity(words_in(x.as_py()), words_in(y.as_py()), least) >= least - 1e-12 for x, y in zip(batch.column(2), batch.column(3), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return met.mapInArrow(run, "a binary, b binary")


def components(edges: DataFrame, label: str = "components") -> DataFrame:
    """Connected components of (a, b) rows by alternating large and small stars: node, comp (the smallest node). Each
    round is materialised; it ends when the edges no longer change."""
    state = Materialised(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct(), label)
    print_ = lambda s: s.df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    mark = print_(state)
    while mark[0]:
        both = state.df.unionByName(state.df.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("rows")).withColumn("m", F.least("m", "u"))
        large = join_split(both, low, ["u"], "rows", 2 * mark[0]).filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct(F.col("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").filter("u <> v").distinct()
        after = Materialised(small, label)
        now = print_(after)
        state.drop()
        state = after
        if now == mark:
            break
        mark = now
    return state.df.select(F.col("u").alias("node"), F.col("v").alias("comp")).unionByName(state.df.select(F.col("v").alias("node"), F.col("v").alias("comp")).distinct())


def compare_blocks(rows: pd.DataFrame, least: float) -> list[tuple[bytes, bytes]]:
    """Links that join different components of a bucket, enough to span what they join. Rows: node, comp, n, words,
    blk, i, j; rows of block i meet rows of block j.

    Two texts can't align more words than the smaller of their counts of words with the same hash, summed over a few
    hundred hashes; pairs that can share enough are aligned unless their components have been joined already."""
    rows = rows.sort_values("node", ignore_index=True)
    blk, first, second = rows["blk"].to_numpy(), int(rows["i"].iloc[0]), int(rows["j"].iloc[0])
    comps = rows["comp"].tolist()
    if len(set(comps)) < 2:
        return []
    texts = [words_in(w) for w in rows["words"]]
    sizes = np.array([len(t) for t in texts])
    sketch = np.stack([np.bincount(t % SKETCH, minlength=SKETCH) for t in texts]).astype(np.int32)
    parent: dict[bytes, bytes] = {c: c for c in comps}

    def root(c: bytes) -> bytes:
        while parent[c] != c:
            parent[c] = parent[parent[c]]
            c = parent[c]
        return c

    links = []
    # the largest component only answers: its rows never start a comparison
    big = rows["comp"].value_counts().sort_index(kind="stable").idxmax()
    for r in range(len(rows)):
        if comps[r] == big:
            continue
        need = least * np.maximum(sizes, sizes[r]) - 1e-9
        meets = ((blk == second) if blk[r] == first else (blk == first)) if first != second else np.ones(len(rows), bool)
        near = np.flatnonzero(meets & (np.minimum(sizes, sizes[r]) >= need))
        near = near[np.minimum(sketch[near], sketch[r]).sum(axis=1) >= need[near]]
        for x in near.tolist():
            if root(comps[r]) != root(comps[x]) and similarity(texts[r], texts[x], least) >= least - 1e-12:
                parent[root(comps[r])] = root(comps[x])
                links.append((rows["node"][r], rows["node"][x]))
    return links


def classes(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = SIMILARITY, tables: int = TABLES, minima: int = MINIMA) -> DataFrame:
    """doc, text_hash, class_id, class_size, keeper for every row: the class, how many rows it has, and whether the
    (id, text) of the row is the one that stands for it. All that is stored on the way is deleted at the end."""
    ship_package(df.sparkSession)
    stored: list[Materialised] = []

    def keep(frame: DataFrame, label: str) -> DataFrame:
        stored.append(Materialised(frame, label))
        return stored[-1].df

    prints = keep(_fingerprints(df, id_col, text_col, tables, minima), "prints")
    one = F.count(F.lit(1))
    nodes = keep(prints.groupBy("node").agg(F.min(F.struct("doc", "text_hash")).alias("first"), one.alias("copies"), F.any_value("n").alias("n"), F.any_value("signatures", True).alias("signatures")), "nodes")
    signed = nodes.select("node", "n", F.explode(F.array_distinct("signatures")).alias("sig"))
    total = nodes.agg(F.coalesce(F.sum(F.size(F.array_distinct("signatures"))), F.lit(0))).first()[0]
    buckets = keep(signed.groupBy("sig").agg(one.alias("size"), F.min(F.struct("node", "n")).alias("head")).filter("size > 1"), "buckets")
    members = keep(join_split(signed, buckets.withColumn("rows", F.col("size")), ["sig"], "rows", total).select("sig", "node", "n", "size", "head"), "members")
    wanted = members.select("node").distinct()
    tokens = keep(prints.filter("words is not null").select("node", "words").join(wanted, "node", "left_semi").dropDuplicates(["node"]), "tokens")

    ratio = F.least("n", "head.n") >= F.lit(least) * F.greatest("n", "head.n") - 1e-9
    stars = keep(members.filter((F.col("node") != F.col("head.node")) & ratio).select(F.col("head.node").alias("a"), F.col("node").alias("b")).distinct(), "pairs")
    links = keep(_verified(stars, tokens, least), "links")
    comps = components(links, "stars")

    placed = keep(members.filter("size > 2").select("sig", "node", "n", "size").join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node")), "placed")
    mixed = placed.groupBy("sig").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1"), one.alias("rows"), F.sum("n").alias("words")).filter("c0 <> c1")
    blocks = F.greatest(F.ceil(F.col("rows") / BLOCK_ROWS), F.ceil(F.col("words") / BLOCK_WORDS)).cast("int")
    rest = join_split(placed, mixed.select("sig", "rows", blocks.alias("blocks")), ["sig"], "rows", total).withColumn("blk", F.expr("cast(pmod(xxhash64(node), blocks) as int)"))
    dealt = rest.withColumn("to", F.explode(F.expr("sequence(0, blocks - 1)"))).select("sig", "node", "n", "comp", "blk", F.least("blk", "to").alias("i"), F.greatest("blk", "to").alias("j"))

    def compare(rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame(compare_blocks(rows, least), columns=["a", "b"], dtype=object)

    more = keep(dealt.join(tokens, "node").groupBy("sig", "i", "j").applyInPandas(compare, "a binary, b binary"), "more")
    final = components(links.unionByName(more), "classes") if more.limit(1).count() else comps

    named = nodes.select("node", "first", "copies").join(final, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    heads = named.groupBy("comp").agg(F.min("first").alias("head"), F.sum("copies").alias("class_size"), one.alias("rows"))
    table = join_split(named, heads, ["comp"], "rows", nodes.count()).select("node", "head", "class_size", F.col("copies").alias("rows"))
    own = join_split(prints.select("doc", "text_hash", "node"), table, ["node"], "rows", prints.count())
    out = Materialised(own.select("doc", "text_hash", F.col("head.doc").alias("class_id"), "class_size", (F.col("doc").eqNullSafe(F.col("head.doc")) & (F.col("text_hash") == F.col("head.text_hash"))).alias("keeper")), "near").df
    for table_ in stored:
        table_.drop()
    return out


def keep_one(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each class with all its columns, whatever their names."""
    names = df.columns
    # columns travel by place, so no name of theirs can meet one of these
    own = df.toDF(*[f"c{i}" for i in range(len(names))])
    doc, text = f"c{names.index(id_col)}", f"c{names.index(text_col)}"
    key = lambda d, h: F.concat_ws(":", F.coalesce(d.cast("string"), F.lit("null")), h, d.isNull())
    heads = classes(own, doc, text).filter("keeper").select(key(F.col("doc"), F.col("text_hash")).alias("key")).distinct()
    met = own.withColumn("key", key(F.col(doc), F.xxhash64(F.coalesce(F.col(text), F.lit(""))))).join(heads, "key").dropDuplicates(["key"])
    return met.select(*[F.col(f"c{i}").alias(name) for i, name in enumerate(names)])
