"""Token counts, byte BPE, packing and transport streams against plain versions and the public libraries."""

import base64
import hashlib
import random
import struct
import zlib
from itertools import pairwise

import pytest

P = pytest.importorskip("mapweave._tokenizer_assets")

from mapweave.llm import byte_bpe, packing, queries, token_counts, transport_stream  # noqa: E402

ODD = [None, "", " ", "\n", "a", "Hello, world.", "  two  spaces\n\nlines \t tab", "don't we've I'm", "é日本 \U0001f600 ÀÉ", "x" * 3000, "\x1c odd \x85", "1234 56,78", "repeat\nrepeat\nrepeat", "<|endoftext|>", "İstanbul ŉ Σας"]


def texts(n=300, seed=4):
    rng = random.Random(seed)
    parts = ["<|endoftext|>", "<|", "|>", "!!", "(", "_", "%%", "a", "the", " ", "  ", "\n", "\t", "'s", "é", "日本", "22", "!", "...", "\xa0", "\U0001f600", "xyz", ", ", ". ", "Ing", "ation"]
    return ODD + ["".join(rng.choice(parts) for _ in range(rng.randint(0, 40))) for _ in range(n)]


def frame(spark, rows):
    """Documents with extra columns whose names the operators use inside."""
    return spark.createDataFrame([(i, t, 0, 1, 2, 3) for i, t in enumerate(rows)], "doc_id bigint, text string, c0 int, _k0 int, grp int, length int")


def test_token_counts_match_a_forward_pass_per_word(spark):
    path = P.path("piece_bpe_32k.model")
    scores = token_counts.piece_scores(path)
    trie = token_counts.CountTrie(scores, max_nodes=500)

    def plain(text):
        total = 0
        for word in (text or "").split():
            w = token_counts.MARK + word
            best = [(0, 0)]
            for end in range(1, len(w) + 1):
                width = len(w[end - 1].encode())
                options = [(best[end - 1][0] + trie.byte_score * width, -(-best[end - 1][1] + width))]
                options += [(best[s][0] + scores[w[s:end]], best[s][1] - 1) for s in range(max(0, end - trie.longest), end) if w[s:end] in scores]
                best.append(max(options))
            total -= best[-1][1]
        return total

    rows = texts()
    assert [trie.total(t) for t in rows] == [plain(t) for t in rows]
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.token_counts(frame(spark, rows), path).collect()}
    assert got == {i: plain(t) for i, t in enumerate(rows)}


def test_trie_is_bounded_inside_a_text():
    path = P.path("piece_bpe_32k.model")
    scores = token_counts.piece_scores(path)
    rng = random.Random(2)
    words = ["".join(rng.choice("etaoinshrdlé日") for _ in range(rng.randint(1, 12))) for _ in range(3000)]
    text = " ".join([*words, *words, "x" * 30_000, "thereinafter" * 2_000])
    wide, narrow = token_counts.CountTrie(scores, max_nodes=10_000_000), token_counts.CountTrie(scores, max_nodes=400)
    most, count = 0, narrow.count

    def watched(word):
        nonlocal most
        out = count(word)
        most = max(most, len(narrow.best))
        return out

    narrow.count = watched
    assert narrow.total(text) == wide.total(text) and most <= 400
    assert all(wide.count_long(w) == wide.count(w) for w in words[:300] + ["", "thereinafter" * 40])


def test_operators_on_no_rows(spark):
    none = frame(spark, []).select("doc_id", "text")
    assert token_counts.token_counts(none, P.path("piece_bpe_32k.model")).count() == 0
    assert byte_bpe.encode_and_decode(none, P.path("byte_bpe_multi_50k.tiktoken"), P.PATTERN, ("n_tokens",)).count() == 0
    assert packing.pack_documents(none, P.path("word_bpe_49k.json")).count() == 0
    assert transport_stream.to_media(none).count() == 0


@pytest.fixture(scope="module")
def coder():
    return byte_bpe.coder_for(P.path("byte_bpe_multi_50k.tiktoken"), P.PATTERN)


@pytest.fixture(scope="module")
def library():
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_multi_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_byte_bpe_is_the_library(spark, coder, library):
    rows = texts(600)
    for t, joined in zip(rows, coder.encode_texts(rows), strict=True):
        ids = library.encode_ordinary(t or "")
        assert joined == ",".join(map(str, ids))
        assert coder.decode_text(joined.split(",") if joined else []) == (t or "").encode()
    out = byte_bpe.encode_and_decode(frame(spark, rows), P.path("byte_bpe_multi_50k.tiktoken"), P.PATTERN, tuple(byte_bpe.OUTPUTS)).collect()
    for r in out:
        t = rows[r["doc_id"]] or ""
        assert r["ids"] == library.encode_ordinary(t) and r["n_tokens"] == len(r["ids"]) and bytes(r["decoded"]) == t.encode()
        assert r["decoded_sha256"] == hashlib.sha256(t.encode()).hexdigest()


def test_prefix_table_appends_and_edits(coder):
    c, rng = coder.coder, random.Random(2)
    for _ in range(60):
        data = "".join(rng.choice("abcthein orgsée") for _ in range(rng.randint(1, 60))).encode()
        last = [0]
        for stop in range(1, len(data) + 1):
            c.append(data, last, stop)
        assert c.tokens(data, last) == c.merged(data)
        start = rng.randint(0, len(data))
        stop = rng.randint(start, len(data))
        changed, fresh = c.edit(data, last, start, stop, b"the")
        assert changed == data[:start] + b"the" + data[stop:] and c.tokens(changed, fresh) == c.merged(changed)
    for left, right in pairwise(c.merged(b"thereinafter ingation")):
        assert c.fits(left, right)


def test_word_codec_is_the_library(monkeypatch):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    codec = packing.WordCodec(P.path("word_bpe_49k.json"), capacity=50)
    monkeypatch.setattr(packing, "BLOCK_CHARS", 40)
    named = ["hello <|endoftext|> world", "<|startoftext|>a<|endoftext|>b.", "(hi!) #$x%% _a_ <|x|> it's", "a" * 50 + " b" * 50]
    rows = texts(900) + named
    assert codec.ids(named[0]) == struct.pack("<3I", 3306, 49407, 1002)
    for text, got in zip(rows, codec.ids_of(rows), strict=True):
        ids = t.encode(text or "", add_special_tokens=False).ids
        assert got == b"".join(i.to_bytes(4, "little") for i in ids), text


@pytest.mark.parametrize("rows", [[], ODD, ["word " * 9000, None, "a b c"] + ["some words here " * n for n in range(80)] + ["same text"] * 30])
def test_packing_is_whole_and_gapless(spark, rows):
    codec = packing.codec_for(P.path("word_bpe_49k.json"))
    df = frame(spark, rows)
    got = packing.pack_documents(df.unionByName(df), P.path("word_bpe_49k.json"), capacity=512).collect()
    want = []
    for i, t in enumerate(rows):
        ids = codec.ids(t) + (1).to_bytes(4, "little")
        want += [(i, k, s // 4, len(ids[s : s + 2048]) // 4, zlib.crc32(ids[s : s + 2048])) for k, s in enumerate(range(0, len(ids), 2048))] * 2
    assert sorted((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == sorted(want)
    bins = {}
    for r in got:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in bins.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 512
    if got:
        assert len(bins) <= packing.bins_needed([r["length"] for r in got], 512) + 1


def test_packing_exchange_between_groups(spark):
    rng = random.Random(6)
    sizes = [rng.randint(1, 90) for _ in range(900)]
    pieces = spark.createDataFrame([(i, 0, 0, s, 7) for i, s in enumerate(sizes)], "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint")
    got = packing.pack_pieces(pieces, capacity=100, group_rows=60).collect()
    assert sorted((r["doc_id"], r["length"]) for r in got) == list(enumerate(sizes))
    fills = {}
    for r in got:
        fills[r["sequence_id"]] = fills.get(r["sequence_id"], 0) + r["length"]
    bound, alone = packing.bins_needed(sizes, 100), sum(len(packing.best_fit(sorted(sizes[i::15], reverse=True), 100)[1]) for i in range(15))
    whole = len(packing.best_fit(sorted(sizes, reverse=True), 100)[1])
    assert max(fills.values()) <= 100 and bound <= len(fills) < alone and len(fills) <= 1.03 * whole
    parts = {r["sequence_id"] >> 24: (r["part_sequences"], r["part_bound"]) for r in got}
    assert sum(n for n, _ in parts.values()) == len(fills) and all(least <= n for n, least in parts.values())
    for part, (n, least) in parts.items():
        own = [r["length"] for r in got if r["sequence_id"] >> 24 == part]
        assert least == packing.bins_needed(own, 100) and n == len({r["sequence_id"] for r in got if r["sequence_id"] >> 24 == part})


def test_equal_rows_do_not_share_a_group(spark):
    pieces = spark.range(3000).selectExpr("7L doc_id", "0 piece", "0L start", "30L length", "9L ids_crc32")
    got = packing.pack_pieces(pieces, capacity=100, group_rows=100).collect()
    places = {}
    for r in got:
        places.setdefault(r["sequence_id"], set()).add(r["offset"])
    assert len(got) == 3000 and len(places) == 1000 and all(x == {0, 30, 60} for x in places.values())


@pytest.mark.parametrize("seed", range(6))
def test_histogram_packing_is_best_fit_decreasing(seed):
    rng = random.Random(seed)
    cap = rng.choice([7, 64, 100, 1000])
    sizes = sorted((min(cap - 1, int(rng.paretovariate(0.8))) for _ in range(rng.randint(1, 2000))), reverse=True)
    counts = {s: sizes.count(s) for s in set(sizes)}
    ranges, bins = packing.fit_histogram(counts, cap)
    assert bins == len(packing.best_fit(sizes, cap)[1])
    spans = {}
    for i, (first, length, start, each, base) in enumerate(ranges):
        end = ranges[i + 1][0] if i + 1 < len(ranges) else len(sizes)
        for rank in range(first, end):
            assert sizes[rank] == length
            spans.setdefault(start + (rank - first) // each, []).append((base + (rank - first) % each * length, length))
    assert set(spans) == set(range(bins))
    for places in spans.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= cap


def test_bounds_never_exceed_an_exact_packing():
    from itertools import product

    rng = random.Random(1)
    for _ in range(60):
        sizes = [rng.randint(1, 10) for _ in range(6)]
        exact = min(len(set(p)) for p in product(range(6), repeat=6) if all(sum(s for s, b in zip(sizes, p, strict=True) if b == x) <= 10 for x in set(p)))
        where, fill = packing.best_fit(sorted(sizes, reverse=True), 10)
        assert packing.bins_needed(sizes, 10) <= exact <= len(fill) and max(fill) <= 10


def test_transport_stream_round_trip(spark):
    rows = [*ODD, "word " * 40_000]
    outputs = tuple(transport_stream.OUTPUTS)
    for r in transport_stream.to_media(frame(spark, rows), outputs).collect():
        payload, n = transport_stream.padded(rows[r["doc_id"]])
        assert bytes(r["payload"]) == payload and r["n_bytes"] == n and len(payload) % 576 == 0 and payload
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["tail_crc32"] == zlib.crc32(payload[-32:])
        assert len(r["media"]) % 188 == 0 and "cc_errors=0;crc_errors=0" in r["feature"] and r["stamps"][0] == 0 and r["random_access"]
    stored = transport_stream.to_media(frame(spark, rows), ("media",))
    assert all(bytes(r["payload"]) == transport_stream.padded(rows[r["doc_id"]])[0] for r in transport_stream.from_media(stored).collect())


def test_transport_stream_damage():
    data = transport_stream.write_stream(bytes(range(256)) * 9 * 64 * 3)
    packets = [data[i : i + 188] for i in range(0, len(data), 188)]
    assert transport_stream.read_stream(b"".join([*packets[:9], packets[8], *packets[9:]])).payload == transport_stream.read_stream(data).payload  # a repeat
    lost = transport_stream.read_stream(b"".join(packets[:9] + packets[10:]))
    assert lost.counter_errors == 1 and len(lost.stamps) == len(transport_stream.read_stream(data).stamps) - 1
    broken = transport_stream.read_stream(packets[0][:9] + b"\x5a" + packets[0][10:] + data[188:])
    assert broken.table_errors >= 1
    assert transport_stream.read_stream(b"").payload == b""
    rng = random.Random(5)
    for trial in range(6000):  # damage anywhere, cut off anywhere: never an exception
        bad = bytearray(data[: rng.choice([188 * 3, 188 * 8, rng.randint(0, 2000)])])
        for _ in range(rng.choice([1, 1, 2, 5, 40])):
            if bad:
                bad[rng.randrange(len(bad))] = rng.choice([0, 0xFF, rng.randrange(256)])
        transport_stream.read_stream(bytes(bad))


def test_stream_packets_follow_the_standard():
    data = transport_stream.write_stream(b"\xff" * 576)
    assert transport_stream.crc_mpeg(transport_stream._PAT) == 0 and transport_stream.crc_mpeg(transport_stream._PMT) == 0
    assert all(data[i] == 0x47 for i in range(0, len(data), 188))
    assert transport_stream.crc_mpeg(b"123456789") == 0x0376E6E7


def test_rules_of_queries():
    assert set(queries.oracle_sql()) <= set(queries.queries())
