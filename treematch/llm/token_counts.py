"""Token counts of documents under a unigram model, by dynamic programming over a trie of distinct pre-tokens.

A pre-token is a word with the word-start mark before it.  Its segmentation is the best-scoring sequence of pieces; among
equal scores the one with fewest tokens.  The forward score of a prefix depends on the prefix alone, so every trie node
holds it once for all pre-tokens that share it, and a terminal is read as a count.  A document's count is the sum over
its pre-tokens; no token is ever materialised.

The vocabulary is a public piece file; its pieces are ordered by frequency, and the score of the piece at rank r is
``-log(r + 2)``.  A character without a piece falls back to one token per UTF-8 byte.

Memory: a worker process keeps at most ``MAX_NODES`` trie nodes and ``MAX_WORDS`` counts and starts afresh beyond either;
pre-tokens over ``LONG`` characters are scored in a window of the longest piece and not stored.

Cases: null and empty texts have no tokens; repeated rows each get their row; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

import functools
import math

from treematch import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

MARK = "▁"
MAX_NODES, MAX_WORDS, LONG = 400_000, 400_000, 256


class Pieces:
    """Scores of pieces, and what a character without a piece costs."""

    def __init__(self, scores: dict[str, float], byte_scores: list[float]):
        self.scores, self.byte_scores = scores, byte_scores
        self.longest = max(map(len, scores), default=1)

    def fallback(self, char: str) -> tuple[float, int]:
        data = char.encode("utf-8", "surrogatepass")
        return sum(self.byte_scores[b] for b in data), len(data)


@functools.lru_cache(maxsize=2)
def read_pieces(path: str) -> Pieces:
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    scores, byte_scores = {}, [0.0] * 256
    for i in range(model.get_piece_size()):
        if model.is_byte(i):
            byte_scores[int(model.id_to_piece(i)[3:-1], 16)] = -math.log(model.get_piece_size())
        elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
            scores[model.id_to_piece(i)] = -math.log(2 - model.get_score(i))
    return Pieces(scores, byte_scores)


class ForwardTrie:
    """Nodes hold (forward score, tokens) of the prefix they stand for."""

    def __init__(self, pieces: Pieces):
        self.pieces = pieces
        self.clear()

    def clear(self) -> None:
        self.child: dict[tuple[int, str], int] = {}
        self.score, self.tokens = [0.0], [0]

    def _step(self, word: str, end: int, score_at, tokens_at) -> tuple[float, int]:
        """The best way to reach ``end``; score_at and tokens_at give the state of a shorter prefix."""
        get, best, fewest = self.pieces.scores.get, -math.inf, 0
        for start in range(max(0, end - self.pieces.longest), end):
            s = get(word[start:end])
            if s is not None:
                s += score_at(start)
                t = tokens_at(start) + 1
                if s > best or s == best and t < fewest:
                    best, fewest = s, t
        if word[end - 1] not in self.pieces.scores:
            s, t = self.pieces.fallback(word[end - 1])
            s, t = s + score_at(end - 1), t + tokens_at(end - 1)
            if s > best or s == best and t < fewest:
                best, fewest = s, t
        return best, fewest

    def count(self, word: str) -> int:
        if len(word) > LONG:
            return self._long(word)
        if len(self.score) > MAX_NODES:
            self.clear()
        path, child, score, tokens = [0], self.child, self.score, self.tokens
        for end, char in enumerate(word, 1):
            node = child.get((path[-1], char))
            if node is None:
                s, t = self._step(word, end, lambda i: score[path[i]], lambda i: tokens[path[i]])
                node = child[(path[-1], char)] = len(score)
                score.append(s)
                tokens.append(t)
            path.append(node)
        return tokens[path[-1]]

    def _long(self, word: str) -> int:
        keep = self.pieces.longest + 1
        scores, tokens = {0: 0.0}, {0: 0}
        for end in range(1, len(word) + 1):
            scores[end], tokens[end] = self._step(word, end, scores.__getitem__, tokens.__getitem__)
            scores.pop(end - keep, None)
            tokens.pop(end - keep, None)
        return tokens[len(word)]


class Counts(dict):
    """Token counts by word, filled from the trie on first sight."""

    def __init__(self, pieces: Pieces):
        self.trie = ForwardTrie(pieces)

    def __missing__(self, word: bytes) -> int:
        n = self.trie.count(MARK + word.decode("utf-8", "surrogatepass"))
        if len(word) <= LONG:
            if len(self) >= MAX_WORDS:
                self.clear()
            self[word] = n
        return n


@functools.lru_cache(maxsize=2)
def counts(path: str) -> Counts:
    """One table per worker process and vocabulary."""
    return Counts(read_pieces(path))


def _counter(path: str):
    def run(text: pa.Array) -> pa.Array:
        table, words, tokens = counts(path), [], []
        for x in text:
            t = x.as_py()
            found = t.encode("utf-8", "surrogatepass").split() if t else ()
            words.append(len(found))
            tokens.append(sum(map(table.__getitem__, found)))
        return pa.StructArray.from_arrays([pa.array(words, pa.int64()), pa.array(tokens, pa.int64())], ["n_pretokens", "n_tokens"])

    return run


def token_counts(text: Column, path: str | None = None) -> Column:
    """struct(n_pretokens, n_tokens)."""
    return arrow_udf(_counter(str(path or _tokenizer_assets.path("piece_bpe_32k.model"))), "n_pretokens bigint, n_tokens bigint")(text.cast("string"))


def count(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", path: str | None = None) -> DataFrame:
    return docs.select(F.col(doc_id).alias("doc_id"), token_counts(F.col(text), path).alias("c")).select("doc_id", "c.*")
