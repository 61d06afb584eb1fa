"""Best-fit packing of token pieces into sequences of a fixed capacity, certified by lower bounds.

1. Every document becomes its ids plus an end id, cut into full pieces of ``capacity`` tokens and one remainder.
   Full pieces are sequences by themselves.
2. The remainders are dealt into partitions of a bounded size and packed by best-fit decreasing. Every partition is
   certified: dual-feasible functions give a lower bound on the sequences that its pieces need.
3. If all sequences together are as few as the same bound on the whole corpus, nothing moves. Otherwise partitions
   with a gap (more sequences than certified, or than their tokens' share) throw their documents together, and
   best-fit decreasing runs again over all of them at once: it needs only how many pieces there are of each length,
   so its state is bounded by ``capacity`` and not by the corpus, and rows find their place by their rank.

Null and empty texts are one end token. Rows that repeat an id, or are equal in all columns, are packed each. Ties of
length are broken by place. An empty table gives an empty table. Texts are read whole; other columns are not read.
The library's rules hold for special tokens' names in a text: they become the special ids."""

from __future__ import annotations

import re
import struct
import zlib
from bisect import bisect_left, insort
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mapweave.llm.common import Generations, Materialised, give_back, ship_package
from mapweave.operators.pack import global_rank

CAPACITY = 4096
END_ID = 1
#: Remainders that one task packs at a time.
GROUP_ROWS = 4_000
#: Characters that are split and looked up at a time.
BLOCK_CHARS = 1 << 22
#: Rows whose ids are held at a time.
SLICE = 2_048
_BLANK = re.compile("[ \t-\r]")
_codecs: dict = {}


class WordCodec:
    """Ids of whole texts by a tokenizer file whose splitting pattern never crosses white space. Chunks between ASCII
    white space are numbered by Arrow; distinct ones are encoded by the library once, and the ids of a text are
    gathered from those by array operations.

    Plain words (letters of the Latin blocks only, perhaps between ASCII punctuation) are one match of the pattern each
    beside their marks, so many of them go to the library in one call and the ids are cut after every token that ends a
    word. Apostrophes and the signs of special tokens' names don't count as marks."""

    #: Letters of the Latin blocks, without those that lower-casing or composing turns into several, between marks.
    PLAIN = re.compile(r"""([!-&(-/:;=?@\[-`{}~]*)([A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u0148\u014a-\u01ef\u01f1-\u024f]+)([!-&(-/:;=?@\[-`{}~]*)""")

    def __init__(self, path: str, capacity: int = 300_000):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.table = Generations(capacity)
        vocabulary = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for token, i in vocabulary.items() if token.endswith("</w>")]] = True

    def direct(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def learn_plain(self, words: list[str]) -> None:
        if not words:
            return
        ids = np.array(self.tokenizer.encode_batch_fast([" ".join(words)], add_special_tokens=False)[0].ids, "<u4")
        cuts = np.flatnonzero(self.ends[ids]) + 1
        if len(cuts) == len(words):
            data, ends = ids.tobytes(), (4 * cuts).tolist()
            self.table.current.update(zip(words, [data[a:b] for a, b in zip([0, *ends], ends, strict=False)], strict=True))
        else:
            self.table.current.update(zip(words, self.direct(words), strict=True))

    def learn(self, chunks: list[str]) -> None:
        """Puts the ids of all chunks into the table."""
        words, marked, rest, match = set(), [], set(), self.PLAIN.fullmatch
        for chunk in self.table.missing(chunks):
            found = match(chunk)
            if not found:
                rest.add(chunk)
            elif found[1] or found[3]:
                marked.append((chunk, *found.groups()))
            else:
                words.add(chunk)
        words.update(self.table.missing([m[2] for m in marked]))
        self.learn_plain(list(words))
        rest.update(self.table.missing([m[i] for m in marked for i in (1, 3)]))
        table, rest = self.table.current, list(rest)
        table.update(zip(rest, self.direct(rest), strict=True))
        for chunk, before, word, after in marked:
            table[chunk] = table[before] + table[word] + table[after]

    def _block(self, texts: pa.Array) -> list[bytes]:
        split = pc.ascii_split_whitespace(texts)
        coded = split.values.dictionary_encode()
        chunks, codes = coded.dictionary.to_pylist(), coded.indices.to_numpy()
        self.table.turn()
        self.learn(chunks)
        known = list(map(self.table.current.__getitem__, chunks))
        sizes = np.fromiter(map(len, known), np.int32, len(known)) >> 2
        pool, first = np.frombuffer(b"".join(known), "<u4"), np.cumsum(sizes, dtype=np.int32) - sizes
        n = sizes[codes]
        # a block holds fewer than 2^31 ids: four at most for each of its characters and the one text that it ends with
        ends = np.cumsum(n, dtype=np.int32)
        at = np.repeat(first[codes] - (ends - n), n)
        at += np.arange(len(at), dtype=np.int32)
        ids = pool.take(at)
        bounds = np.concatenate([[0], ends])[split.offsets.to_numpy()].tolist()
        return [ids[a:b].tobytes() for a, b in zip(bounds, bounds[1:], strict=False)]

    def ids_of(self, texts: pa.Array | list[str | None]) -> list[bytes]:
        """Little-endian ids of each text. Texts go in blocks of about ``BLOCK_CHARS`` bytes; longer ones are cut at white
        space into blocks of their own."""
        column = pc.fill_null(texts if isinstance(texts, pa.Array) else pa.array(texts, pa.large_string()), "")
        sizes = pc.binary_length(column).to_numpy(zero_copy_only=False).tolist()
        out: list[bytes] = []
        begin, total = 0, 0
        for row, size in enumerate([*sizes, BLOCK_CHARS]):
            if total + size >= BLOCK_CHARS or row == len(sizes):
                if row > begin:
                    out += self._block(column.slice(begin, row - begin))
                begin, total = row, 0
            if row < len(sizes) and size >= BLOCK_CHARS:
                text, at, parts = column[row].as_py(), 0, []
                while at < len(text):
                    blank = _BLANK.search(text, at + BLOCK_CHARS)
                    part = text[at : blank.start()] if blank else text[at:]
                    parts += self._block(pa.array([part], pa.large_string()))
                    at += len(part)
                out.append(b"".join(parts))
                begin, total = row + 1, 0
            else:
                total += size
        return out

    def ids(self, text: str | None) -> bytes:
        return self.ids_of([text])[0]


def codec_for(path: str) -> WordCodec:
    if path not in _codecs:
        _codecs[path] = WordCodec(path)
    return _codecs[path]


def token_pieces(df: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Pieces of every text: doc_id, piece, start, length, ids_crc32 (and the ids themselves where asked)."""
    ship_package(df.sparkSession)
    id_type = df.schema[id_col].dataType.simpleString()
    schema = f"doc_id {id_type}, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids
    end = struct.pack("<I", end_id)

    def run(batches: Iterator[pa.RecordBatch]):
        codec = codec_for(tokenizer_path)
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE):
                part = batch.slice(at, SLICE)
                rows, piece, start, length, crc, lists = [], [], [], [], [], []
                for row, found in enumerate(codec.ids_of(part.column(1))):
                    ids = found + end
                    for k, begin in enumerate(range(0, len(ids), 4 * capacity)):
                        chunk = ids[begin : begin + 4 * capacity]
                        rows.append(row)
                        piece.append(k)
                        start.append(begin // 4)
                        length.append(len(chunk) // 4)
                        crc.append(zlib.crc32(chunk))
                        if with_ids:
                            lists.append(list(struct.unpack(f"<{len(chunk) // 4}I", chunk)))
                arrays = [part.column(0).take(pa.array(rows, type=pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
                names = ["doc_id", "piece", "start", "length", "ids_crc32"]
                if with_ids:
                    arrays.append(pa.array(lists, pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(arrays, names=names)
        # a worker process lives on after its task: what it learnt is given back
        codec.table = Generations(codec.table.capacity)
        give_back()

    return df.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text")).mapInArrow(run, schema)


def best_fit(lengths: list[int], capacity: int) -> tuple[list[int], list[int]]:
    """Best-fit for lengths in descending order: the bin of each and the fill of each bin. The tightest bin that
    still holds the piece gets it; among equals the newest."""
    room: list[int] = []  # distinct free amounts, ascending
    having: dict[int, list[int]] = {}
    where, fill = [], []
    for size in lengths:
        at = bisect_left(room, size)
        if at < len(room):
            free = room[at]
            bins = having[free]
            bin_ = bins.pop()
            if not bins:
                del room[at], having[free]
        else:
            bin_, free = len(fill), capacity
            fill.append(0)
        where.append(bin_)
        fill[bin_] += size
        left = free - size
        if left:
            if left not in having:
                insort(room, left)
                having[left] = []
            having[left].append(bin_)
    return where, fill


def bins_needed(lengths, capacity: int) -> int:
    """Lower bound on the bins of any packing of lengths (a list, or counts by length), from two families of
    dual-feasible functions: for a threshold e, pieces over capacity - e count whole, pieces under e nothing, others
    their size; and the rounding family that counts floor((k + 1) * size / capacity) in units of 1/k."""
    counts = Counter(lengths)
    sizes = sorted(counts)
    if not sizes:
        return 0
    sums, number = [0], [0]
    for s in sizes:
        sums.append(sums[-1] + s * counts[s])
        number.append(number[-1] + counts[s])
    best = -(-sums[-1] // capacity)
    for e in (s for s in sizes if 2 * s <= capacity):
        low, high = bisect_left(sizes, e), bisect_left(sizes, capacity - e + 1)
        best = max(best, -(-((number[-1] - number[high]) * capacity + sums[high] - sums[low]) // capacity))
    for k in (1, 2, 3, 4, 5, 7):
        units = sum(n * (s * k if (k + 1) * s % capacity == 0 else (k + 1) * s // capacity * capacity) for s, n in counts.items())
        best = max(best, -(-units // (k * capacity)))
    return best


def fit_histogram(counts: dict[int, int], capacity: int) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Best-fit decreasing over any number of pieces, given how many there are of each length. Equal pieces fill the
    tightest bin until it is too full for one more, so bins with the same room are handled as ranges of bin numbers.
    Returns the ranges (first rank, length, first bin, pieces a bin, offset) in the order of falling lengths, where
    ranks count the pieces from 0, and the number of bins. Work and result are bounded by ``capacity`` squared."""
    room: list[int] = []  # distinct free amounts, ascending
    having: dict[int, list[tuple[int, int]]] = {}
    placed, rank, bins = [], 0, 0
    for length in sorted((x for x in counts if counts[x]), reverse=True):
        left = counts[length]
        while left:
            at = bisect_left(room, length)
            if at < len(room):
                free = room[at]
                first, n = having[free].pop()
                if not having[free]:
                    del room[at], having[free]
            else:
                free, first, n = capacity, bins, -(-left // (capacity // length))
                bins += n
            each = min(free // length, left)
            used = min(n, left // each)
            placed.append((rank, length, first, each, capacity - free))
            rank, left = rank + used * each, left - used * each
            for amount, start, many in ((free - each * length, first, used), (free, first + used, n - used)):
                if amount and many:
                    if amount not in having:
                        insort(room, amount)
                        having[amount] = []
                    having[amount].append((start, many))
    return placed, bins


_PLACED = "grp bigint, bin bigint, offset bigint, part_sequences bigint, part_bound bigint, released boolean"


def _pack_group(capacity: int):
    def pack(key, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["length", "doc_id", "piece", "ids_crc32"], ascending=[False, True, True, True], ignore_index=True, kind="stable")
        lengths = rows["length"].tolist()
        where, fill = best_fit(lengths, capacity)
        bound = bins_needed(lengths, capacity)
        offset, at = [], [0] * len(fill)
        for size, b in zip(lengths, where, strict=True):
            offset.append(at[b])
            at[b] += size
        return rows.drop(columns="grp").assign(grp=int(key[0]), bin=where, offset=offset, part_sequences=len(fill), part_bound=bound, released=len(fill) > min(bound, -(-sum(lengths) // capacity)))

    return pack


def _pack_together(rows: DataFrame, counts: dict[int, int], capacity: int, grp: int) -> DataFrame:
    """One packing of all ``rows``, whose lengths are counted in ``counts``."""
    ranges, bins = fit_histogram(counts, capacity)
    bound = bins_needed(counts, capacity)
    shared = rows.sparkSession.sparkContext.broadcast(np.array(ranges, np.int64).reshape(-1, 5))
    ranked = global_rank(rows.withColumn("_down", -F.col("length")), ["_down", "doc_id", "piece", "ids_crc32"], "_rank").select(*rows.columns, "_rank")
    names = [*rows.columns, "grp", "bin", "offset", "part_sequences", "part_bound", "released"]
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.schema.fields) + ", " + _PLACED

    def run(batches: Iterator[pa.RecordBatch]):
        table = shared.value
        for batch in batches:
            rank = batch.column(batch.num_columns - 1).to_numpy()
            first, length, start, each, base = table[np.searchsorted(table[:, 0], rank, "right") - 1].T
            at = rank - first
            same = lambda v: pa.array(np.full(len(rank), v))
            made = [same(grp), pa.array(start + at // each), pa.array(base + at % each * length), same(bins), same(bound), same(False)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *made], names=names)

    return ranked.mapInArrow(run, schema)


def pack_pieces(pieces: DataFrame, capacity: int = CAPACITY, group_rows: int = GROUP_ROWS) -> DataFrame:
    """Packs the frame of ``token_pieces``: its columns plus sequence_id, offset, and the certificate of the partition
    that a piece was packed in: part_sequences (how many it has) and part_bound (how many it needs at least). Sequence
    ids are group and bin in one number. Materialises one narrow row per piece twice, in the shared folder."""
    id_type = pieces.schema["doc_id"].dataType.simpleString()
    cols = ["doc_id", "piece", "start", "length", "ids_crc32"]
    made = ["sequence_id", "offset", "part_sequences", "part_bound"]
    base = Materialised(pieces.select(*cols), "pieces").df
    one = F.lit(1).cast("bigint")
    full = base.filter(F.col("length") >= capacity).select(*cols, F.monotonically_increasing_id().bitwiseOR(F.lit(1 << 62)).alias("sequence_id"), F.lit(0).cast("bigint").alias("offset"), one.alias("part_sequences"), one.alias("part_bound"))
    rest = base.filter(F.col("length") < capacity)
    # one row per length under the capacity: bounded by it
    counts = dict(rest.groupBy("length").count().collect())
    groups = max(1, -(-sum(counts.values()) // group_rows))
    # dealt by place in the stored table, so that rows that repeat an id don't meet in one group
    dealt = rest.withColumn("grp", F.expr(f"pmod(xxhash64(monotonically_increasing_id()), {groups})"))
    done = Materialised(dealt.groupBy("grp").applyInPandas(_pack_group(capacity), f"doc_id {id_type}, piece int, start bigint, length bigint, ids_crc32 bigint, {_PLACED}"), "packed").df
    parts = done.groupBy("released", "grp").agg(F.first("part_sequences").alias("n")).groupBy("released").agg(F.sum("n")).collect()
    bins = {r[0]: r[1] for r in parts}
    packed = done
    if bins.get(True) and sum(bins.values()) > bins_needed(counts, capacity):
        again = dict(done.filter("released").groupBy("length").count().collect())
        if fit_histogram(again, capacity)[1] < bins[True]:
            packed = done.filter("not released").unionByName(_pack_together(done.filter("released").select(*cols), again, capacity, groups))
    numbered = packed.withColumn("sequence_id", F.col("grp") * F.lit(1 << 24) + F.col("bin"))
    return full.unionByName(numbered.select(*cols, *made))


def pack_documents(df: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset and the certificate for every piece of every text."""
    return pack_pieces(token_pieces(df, tokenizer_path, capacity, end_id, id_col, text_col), capacity)
