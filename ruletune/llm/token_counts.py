"""Token counts of a unigram model by dynamic programming over a shared trie.

The distinct pre-tokens of a batch of documents (blank-separated words with a leading word mark) form a trie.  Every node has the best
score of a segmentation of its prefix and that segmentation's number of tokens, computed once for all pre-tokens that share the prefix; a
pre-token's count is its last node's, and is remembered for later batches of the task, up to `KNOWN` pre-tokens.

The vocabulary is a public SentencePiece file.  Its own scores are used if it is a unigram model; the scores of a merge
vocabulary are ranks, which become Zipf log probabilities, -log(rank + 2.7).  Scores are whole numbers of 1/10000, so equal sums are equal; of
equal scores the fewer tokens win.  A character that no piece begins with or reaches is spelled in UTF-8 byte tokens.

Null or wordless text: no pre-tokens, no tokens.  Null ids and repeated rows stay rows.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import astuple, dataclass

from pyspark.sql import DataFrame

from .shared import map_columns

MARK, KNOWN, LONG, ROWS = "▁", 600_000, 4096, 4000
VOCABULARY = "/opt/tokenizers/piece_bpe_32k.model"


@dataclass(frozen=True)
class Vocabulary:
    scores: dict[str, int]
    byte_score: int  # of one byte token


def load(path: str = VOCABULARY) -> Vocabulary:
    """Pieces and scores of a SentencePiece file, read on the driver."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    plain = [i for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
    ranks = all(float(model.get_score(i)).is_integer() for i in plain[:1000])
    scores = {model.id_to_piece(i): round(1e4 * (-math.log(2.7 - model.get_score(i)) if ranks else model.get_score(i))) for i in plain}
    return Vocabulary(scores, min(scores.values()) - 100_000)


class Trie:
    """Pre-tokens with forward scores.

    The trie of a set of pre-tokens is walked in preorder, which is the order of the sorted set: the stack holds the nodes of the present
    path, and a node is computed when the walk first enters it, from its parent alone.  Besides its score a node has the pieces
    that are still open in it: where they are in the vocabulary's own trie, and the score and tokens before them.
    """

    def __init__(self, vocabulary: Vocabulary, limit: int = KNOWN) -> None:
        self._byte, self._limit, self.computed = vocabulary.byte_score, limit, 0
        self._known: dict[str, int] = {}
        self._pieces: dict = {}
        for piece, score in vocabulary.scores.items():
            node = self._pieces
            for char in piece:
                node = node.setdefault(char, {})
            node[""] = score

    def _enter(self, parent: tuple, char: str) -> tuple:
        """A child node: (score, tokens, open pieces)."""
        score, tokens, still = parent
        size = 1 if char < "\x80" else len(char.encode())
        best, fewest, after = score + size * self._byte, tokens + size, []
        for at, before, count in (*still, (self._pieces, score, tokens)):
            at = at.get(char)
            if at is not None:
                ends = at.get("")
                if ends is not None:
                    total = before + ends
                    if total > best or total == best and count + 1 < fewest:
                        best, fewest = total, count + 1
                after.append((at, before, count))
        self.computed += 1
        return best, fewest, after

    def insert(self, words: set[str]) -> None:
        """Count the tokens of new words, each with the word mark in front."""
        root = self._enter((0, 0, []), MARK)
        stack, last, enter = [root], "", self._enter
        for word in sorted(words):
            if len(word) > LONG:  # alone, so that its path is not kept
                node = root
                for char in word:
                    node = enter(node, char)
                self._known[word] = node[1]
                continue
            shared = 0
            for x, y in zip(last, word):  # noqa: B905
                if x != y:
                    break
                shared += 1
            del stack[shared + 1 :]
            node = stack[-1]
            for char in word[shared:]:
                node = enter(node, char)
                stack.append(node)
            self._known[word], last = node[1], word

    def counts(self, texts: list[list[str]]) -> list[int]:
        """Tokens of each list of words."""
        distinct: set[str] = set()
        for words in texts:
            distinct.update(words)
        if len(self._known) + len(distinct) > self._limit:
            self._known.clear()
        self.insert(distinct.difference(self._known))
        known = self._known
        return [sum(map(known.__getitem__, words)) for words in texts]


def count_tokens(docs: DataFrame, vocabulary: Vocabulary | None = None) -> DataFrame:
    """(doc_id, n_pretokens, n_tokens) for every row of `docs` (doc_id, text)."""
    shared = docs.sparkSession.sparkContext.broadcast(astuple(vocabulary or load()))

    def make() -> Callable[..., list]:
        trie = Trie(Vocabulary(*shared.value))

        def work(ids, texts):
            words = [(text or "").split() for text in texts.to_pylist()]
            return [ids, list(map(len, words)), trie.counts(words)]

        return work

    return map_columns(docs, ["doc_id", "text"], "doc_id long, n_pretokens long, n_tokens long", make, ROWS)
