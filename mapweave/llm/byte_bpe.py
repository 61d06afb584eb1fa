"""Byte-level BPE encoding and decoding by prefix dynamic programming.

For every prefix of a byte string the encoder stores the one token that ends the prefix's valid encoding. A token
list is the encoding of its bytes exactly when each neighbouring pair is the encoding of the pair's own bytes, so the
last token of a longer prefix is the one vocabulary entry that ends there and fits the stored last token before it.
Appending bytes only adds entries, and an edit only re-computes entries behind it.

Null texts count as empty: no tokens, zero bytes. Repeated rows are encoded each, rows with a null id too. An empty
table gives an empty table. Texts are read whole; other columns are not read."""

from __future__ import annotations

import base64
import hashlib
import re
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame

from mapweave.llm.common import Generations, append_columns

_coders: dict = {}
_PAIR_CAPACITY = 400_000
_TWO_SPACES = re.compile(r"\s\s")


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, filter(bytes.strip, lines))}


class PrefixCoder:
    """Encoder of single pieces (matches of the splitting pattern)."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.longest = max(map(len, ranks), default=1)
        self.bytes_of = {rank: token for token, rank in ranks.items()}
        self.name_of = {rank: str(rank) for rank in ranks.values()}
        #: Every ending of a token, with the rank of those that are tokens and -1 for the others: a search for the last
        #: token of a prefix goes backwards and stops at the first ending that no token has.
        self.endings: dict[bytes, int] = {}
        for token in ranks:
            for i in range(len(token)):
                self.endings.setdefault(token[i:], -1)
        self.endings.update(ranks)
        self.pairs: dict[int, bool] = {}
        self.proper: dict[int, bool] = {}
        self.parts: dict[int, tuple[int, int] | None] = {}
        self.spines: tuple[dict, dict] = ({}, {})

    def merged(self, data: bytes, barred: int | None = None) -> list[int]:
        """Plain BPE by merge rank, for the short bytes of tokens; ``barred`` is a rank that is not merged."""
        parts = [data[i : i + 1] for i in range(len(data))]
        rank = self.ranks.get
        while len(parts) > 1:
            lowest, place = None, -1
            for i in range(len(parts) - 1):
                r = rank(parts[i] + parts[i + 1])
                if r is not None and r != barred and (lowest is None or r < lowest):
                    lowest, place = r, i
            if lowest is None:
                break
            parts[place : place + 2] = [parts[place] + parts[place + 1]]
        return [self.ranks[p] for p in parts]

    def is_proper(self, token: int) -> bool:
        """Whether merging the token's bytes leads to the token itself."""
        known = self.proper.get(token)
        if known is None:
            known = self.proper[token] = self.merged(self.bytes_of[token]) == [token]
        return known

    def halves(self, token: int) -> tuple[int, int] | None:
        """The two tokens that a token is merged from; none for a single byte."""
        known = self.parts.get(token, 0)
        if known == 0:
            data = self.bytes_of[token]
            known = None
            if len(data) > 1:
                # the last merge joins what is left when the token's own rank is barred
                left = self.merged(data, token)
                known = (left[0], left[1]) if len(left) == 2 else None
            self.parts[token] = known
        return known

    def spine(self, token: int, side: int) -> list[tuple[bytes, int, int]]:
        """Tokens on the border of a token's merge tree, from the whole down: bytes, rank since when they exist (-1 for
        a single byte), rank at which they are merged away (none for the whole)."""
        known = self.spines[side].get(token)
        if known is None:
            known, gone = [], 1 << 60
            now = token
            while True:
                data, pair = self.bytes_of[now], self.halves(now)
                known.append((data, now if pair else -1, gone))
                if pair is None:
                    break
                now, gone = pair[side], now
            self.spines[side][token] = known
        return known

    def fits(self, left: int, right: int) -> bool:
        """Whether [left, right] is the encoding of its own bytes: no border tokens of the two could ever be merged
        with each other while both exist. Merges of one rank run from the left, hence the two comparisons differ."""
        key = left << 20 | right
        known = self.pairs.get(key)
        if known is None:
            if len(self.pairs) >= _PAIR_CAPACITY:
                self.pairs.clear()
            known, rank = self.is_proper(left) and self.is_proper(right), self.ranks.get
            if known:
                for x, since_x, gone_x in self.spine(left, 1):
                    for y, since_y, gone_y in self.spine(right, 0):
                        r = rank(x + y)
                        if r is not None:
                            when = max(r, since_x, since_y)
                            if when < gone_x and when <= gone_y:
                                known = False
                                break
                    if not known:
                        break
            self.pairs[key] = known
        return known

    def append(self, data: bytes, last: list[int], stop: int | None = None) -> None:
        """Extends ``last`` (last token by prefix length; entry 0 is unused) to the prefixes of ``data`` up to ``stop`` bytes."""
        ending, pairs, proper = self.endings.get, self.pairs, self.proper
        for end in range(len(last), (len(data) if stop is None else stop) + 1):
            for start in range(end - 1, -1, -1):
                token = ending(data[start:end])
                if token is None:
                    raise ValueError(f"no valid token ends at byte {end}: the vocabulary lacks single bytes")
                if token < 0:
                    continue
                if start:
                    ok = pairs.get(last[start] << 20 | token)
                    if ok is None:
                        ok = self.fits(last[start], token)
                else:
                    ok = proper.get(token)
                    if ok is None:
                        ok = self.is_proper(token)
                if ok:
                    last.append(token)
                    break
            else:
                raise ValueError(f"no valid token ends at byte {end}: the vocabulary lacks single bytes")

    def tokens(self, data: bytes, last: list[int]) -> list[int]:
        out, end = [], len(data)
        while end:
            out.append(last[end])
            end -= len(self.bytes_of[last[end]])
        return out[::-1]

    def encode_many(self, pieces: list[bytes]) -> list[str]:
        """Ids of the pieces, which are sorted, as decimals joined by commas; neighbours share the entries of their
        common prefix."""
        out: list[str] = []
        before, last = b"", [0]
        whole_rank, name_of, bytes_of = self.ranks.get, self.name_of, self.bytes_of
        for piece in pieces:
            whole = whole_rank(piece)
            if whole is not None:  # a piece that is an entry of the vocabulary is never split
                out.append(name_of[whole])
                continue
            shared, most = 0, min(len(before), len(piece))
            while shared < most and before[shared] == piece[shared]:
                shared += 1
            del last[shared + 1 :]
            self.append(piece, last)
            names, end = [], len(piece)
            while end:
                token = last[end]
                names.append(name_of[token])
                end -= len(bytes_of[token])
            names.reverse()
            out.append(",".join(names))
            before = piece
        return out

    def edit(self, data: bytes, last: list[int], start: int, stop: int, new: bytes) -> tuple[bytes, list[int]]:
        """Replaces bytes start..stop; entries before ``start`` are kept, entries behind the edit are re-used as soon
        as every window that a token can reach back into agrees with the old encoding's."""
        changed = data[:start] + new + data[stop:]
        fresh = last[: start + 1]
        shift = len(new) - (stop - start)
        agree = 0
        for end in range(start + 1, len(changed) + 1):
            self.append(changed, fresh, end)
            old = end - shift
            if end > start + len(new) and old > stop and old < len(last) and last[old] == fresh[end]:
                agree += 1
                if agree >= self.longest:
                    fresh.extend(last[old + 1 :])
                    break
            else:
                agree = 0
        return changed, fresh


class TextCoder:
    """Whole texts: splits by the pattern, encodes distinct pieces once, joins ids.

    Where no two white-space characters are neighbours, a single space or line feed always starts a new match, so the
    text is cut there and chunks are looked up whole; other texts go through the pattern directly."""

    def __init__(self, path: str, pattern: str):
        import regex

        self.coder = PrefixCoder(load_ranks(path))
        self.find = regex.compile(pattern).findall
        self.pieces = Generations(100_000)
        self.chunks = Generations(300_000)
        self.word_of = {str(r): t for t, r in self.coder.ranks.items()}

    def _join(self, found: list[str]) -> str:
        return ",".join(map(self.pieces.current.__getitem__, found))

    def _learn(self, found) -> None:
        """Encodes matches that the table lacks."""
        fresh = sorted((p.encode("utf-8"), p) for p in self.pieces.missing(found))
        self.pieces.current.update(zip([p for _, p in fresh], self.coder.encode_many([b for b, _ in fresh]), strict=True))

    def _learn_chunks(self, chunks) -> None:
        """Encodes chunks that follow a space or begin with a line feed. A chunk of letters is one match together with
        its space, with a mark behind it two; they make up nearly all text. The others go through the pattern."""
        words, marked, rest = set(), [], {}
        for chunk in self.chunks.missing(chunks):
            if chunk.isalpha():
                words.add(chunk)
            elif chunk[-1:] in (".", ",") and chunk[:-1].isalpha():
                marked.append(chunk)
            else:
                rest[chunk] = self.find(chunk if chunk[:1] == "\n" else " " + chunk)
        words.update(self.chunks.missing([c[:-1] for c in marked]))
        table = self.chunks.current
        fresh = sorted((w.encode("utf-8"), w) for w in words)
        table.update(zip([w for _, w in fresh], self.coder.encode_many([b" " + b for b, _ in fresh]), strict=True))
        if marked or rest:
            self._learn(chain((".", ","), chain.from_iterable(rest.values())))
            marks = {m: "," + self.pieces.current[m] for m in ".,"}
            for chunk in marked:
                table[chunk] = table[chunk[:-1]] + marks[chunk[-1]]
            for chunk, parts in rest.items():
                table[chunk] = self._join(parts)

    def encode_texts(self, texts: list[str | None]) -> list[str]:
        """Ids of each text as decimals joined by commas."""
        self.pieces.turn()
        self.chunks.turn()
        split: list[tuple[list[str], list[str]]] = []
        for text in texts:
            text = text or ""
            if _TWO_SPACES.search(text):
                split.append((self.find(text), []))
            else:
                first, *rest = text.replace("\n", " \n").split(" ")
                split.append((self.find(first), rest))
        self._learn(chain.from_iterable(heads for heads, _ in split))
        self._learn_chunks(chain.from_iterable(rest for _, rest in split))
        get, out = self.chunks.current.__getitem__, []
        for heads, rest in split:
            parts = [self._join(heads)] if heads else []
            parts += map(get, rest)
            out.append(",".join(parts))
        return out

    def encode_text(self, text: str | None) -> str:
        return self.encode_texts([text])[0]

    def decode_text(self, ids: list[str]) -> bytes:
        return b"".join(map(self.word_of.__getitem__, ids))


def coder_for(path: str, pattern: str) -> TextCoder:
    key = (path, pattern)
    if key not in _coders:
        _coders[key] = TextCoder(path, pattern)
    return _coders[key]


#: What ``encode_and_decode`` can return for each text.
OUTPUTS = {
    "ids": ("array<int>", pa.list_(pa.int32())),
    "n_tokens": ("bigint", pa.int64()),
    "ids_sha256": ("string", pa.string()),
    "decoded": ("binary", pa.binary()),
    "decoded_sha256": ("string", pa.string()),
}


def encode_and_decode(
    df: DataFrame, path: str, pattern: str, outputs: tuple[str, ...] = ("ids",), id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """One row per input row: the id and the chosen ``outputs`` (see OUTPUTS). Decoded bytes come from the ids."""
    wanted = list(outputs)

    def factory():
        coder = coder_for(path, pattern)

        def work(texts):
            columns = {name: [] for name in wanted}
            for joined in chain.from_iterable(coder.encode_texts(texts[i : i + 128]) for i in range(0, len(texts), 128)):
                ids = joined.split(",") if joined else []
                for name, column in columns.items():
                    if name == "ids":
                        column.append([int(i) for i in ids])
                    elif name == "n_tokens":
                        column.append(len(ids))
                    elif name == "ids_sha256":
                        column.append(hashlib.sha256(joined.encode()).hexdigest())
                    elif name == "decoded":
                        column.append(coder.decode_text(ids))
                    else:
                        column.append(hashlib.sha256(coder.decode_text(ids)).hexdigest())
            return list(columns.values())

        return work

    return append_columns(df, [id_col], [text_col], [(n, *OUTPUTS[n]) for n in wanted], factory)


def decode(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """Bytes of stored ids; null lists give empty bytes."""

    def factory():
        coder = coder_for(path, pattern)
        return lambda lists: [[coder.decode_text([str(i) for i in ids or []]) for ids in lists]]

    return append_columns(df, [id_col], [ids_col], [("decoded", "binary", pa.binary())], factory)
