"""Token counts by dynamic programming over a trie of distinct pre-tokens.

Model: a unigram tokenizer over a public vocabulary. The file gives an order of pieces and no probabilities, so a
piece of rank r scores -ln(r + 2.7) (Zipf's law), held as an integer so that engines and batches agree. A pre-token
is a run of non-space characters with the word mark in front. The best path maximises the score; ties go to fewer
tokens, then to the longer last piece. A character outside the vocabulary costs one token for each UTF-8 byte.

Null and empty texts count 0 tokens. Repeated rows are counted each; a null id stays. An empty table gives an empty
table. Texts are read whole. Other columns are not read. The trie is bounded by ``max_nodes`` at any time, inside a text
too: it starts anew when a pre-token would pass the bound, and pre-tokens over ``LONG_WORD`` characters are counted
beside it by a forward pass that keeps the last few scores only."""

from __future__ import annotations

import math
from array import array

import pyarrow as pa
from pyspark.sql import DataFrame

from mapweave.llm.common import append_columns

MARK = "▁"
SCALE = 1_000_000
LONG_WORD = 10_000
_models: dict = {}


def piece_scores(model_file: str) -> dict[str, int]:
    """Pieces of a sentencepiece vocabulary with integer unigram scores; control and byte pieces are left out."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_file)
    scores: dict[str, int] = {}
    rank = 0
    for i in range(model.get_piece_size()):
        if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i)):
            scores[model.id_to_piece(i)] = -round(SCALE * math.log(rank + 2.7))
            rank += 1
    return scores


class CountTrie:
    """Trie of pre-tokens. Each node holds the best forward score of its prefix and the tokens on that path; both
    depend on the prefix alone, so they are computed when the node is made and shared by all words below it."""

    def __init__(self, scores: dict[str, int], max_nodes: int = 700_000):
        self.scores, self.max_nodes = scores, max_nodes
        self.longest = max(map(len, scores), default=1)
        self.byte_score = -round(SCALE * math.log(len(scores) + 2.7)) - SCALE
        self.reset()

    def reset(self) -> None:
        self.child: dict[int, int] = {}
        self.best, self.tokens = array("q", [0]), array("i", [0])
        self.terminal: dict[str, int] = {}

    def count(self, word: str) -> int:
        """Tokens of one pre-token (without the mark)."""
        text = MARK + word
        path, child, best, tokens = [0], self.child, self.best, self.tokens
        node, depth, n = 0, 0, len(text)
        while depth < n and (nxt := child.get(node << 21 | ord(text[depth]))) is not None:
            node = nxt
            depth += 1
            path.append(node)
        while depth < n:  # new nodes: one forward step each
            depth += 1
            char = text[depth - 1]
            width = len(char.encode("utf-8", "replace"))
            before = path[depth - 1]
            top, least = best[before] + self.byte_score * width, tokens[before] + width
            for start in range(max(0, depth - self.longest), depth):
                score = self.scores.get(text[start:depth])
                if score is not None:
                    at = path[start]
                    value, used = best[at] + score, tokens[at] + 1
                    if value > top or value == top and used < least:
                        top, least = value, used
            fresh = len(best)
            child[node << 21 | ord(char)] = fresh
            best.append(top)
            tokens.append(least)
            node = fresh
            path.append(node)
        count = self.terminal[word] = tokens[node]
        return count

    def count_long(self, word: str) -> int:
        """Tokens of one pre-token by a forward pass over a window of as many scores as the longest piece has characters."""
        text = MARK + word
        window = [(0, 0)]  # score and tokens of the prefixes that end at depth - len(window) + 1 .. depth
        for depth in range(1, len(text) + 1):
            width = len(text[depth - 1].encode("utf-8", "replace"))
            top, least = window[-1][0] + self.byte_score * width, window[-1][1] + width
            for i, (before, used) in enumerate(window):
                score = self.scores.get(text[depth - len(window) + i : depth])
                if score is not None and (before + score > top or before + score == top and used + 1 < least):
                    top, least = before + score, used + 1
            window.append((top, least))
            if len(window) > self.longest:
                del window[0]
        return window[-1][1]

    def total(self, text: str | None) -> int:
        """Tokens of a whole text."""
        words = (text or "").split()
        known = self.terminal
        fresh = set(words).difference(known)
        if len(self.best) + len(fresh) + sum(map(len, fresh)) + 1 <= self.max_nodes and max(map(len, fresh), default=0) <= LONG_WORD:
            for word in sorted(fresh):
                self.count(word)
            return sum(map(known.__getitem__, words))
        counts = {word: known[word] for word in set(words).difference(fresh)}
        for word in sorted(fresh):
            if len(word) > min(LONG_WORD, self.max_nodes - 3):
                counts[word] = self.count_long(word)
                continue
            if len(self.best) + len(word) + 1 > self.max_nodes:
                self.reset()
            counts[word] = self.count(word)
        return sum(map(counts.__getitem__, words))


def trie_for(model_file: str) -> CountTrie:
    if model_file not in _models:
        _models[model_file] = CountTrie(piece_scores(model_file))
    return _models[model_file]


def token_counts(df: DataFrame, model_file: str, id_col: str = "doc_id", text_col: str = "text", out_col: str = "n_tokens") -> DataFrame:
    """One row per input row: the id and the number of tokens. No shuffle: each worker grows its own bounded trie."""

    def factory():
        trie = trie_for(model_file)
        return lambda texts: [[trie.total(t) for t in texts]]

    return append_columns(df, [id_col], [text_col], [(out_col, "bigint", pa.int64())], factory)
