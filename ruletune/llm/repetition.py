"""Quality rules with suffix-array repetition.

The suffix array of a text's words is built by rank doubling; longest common prefixes of neighbours come from the stored ranks.  The intervals of
neighbours with a common prefix are the repeated word runs that cannot be extended to the right; those of them whose occurrences do not all follow the same
word are maximal repeats.  The spans of all maximal repeats of `min_repeat` words or more are united into the covered words.  A document fails if more than
`max_cover` of its words are covered or its longest repeat has more than `max_repeat` words.

The base rule of the contract looks at 8-word windows and 30 % of the words; the verdict is stricter, as it counts shorter repeats and allows less of them.

Null or wordless text: no words, `base_failed` (fewer than 20 words).  Null ids and repeated rows stay rows.  A text of n words needs about 4 n log2(n) bytes
for the ranks if it repeats throughout, and 4 n for each doubling up to its longest repeat otherwise.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame

from .shared import as_bytes, map_columns

WINDOW, MIN_WORDS, MIN_REPEAT, MAX_COVER, MAX_REPEAT = 8, 20, 4, 0.2, 50
_NOT_SYMBOL = bytes(c for c in range(256) if c not in b"#*$%&|<>")
_BLANKS = b" \t\n\x0b\x0c\r"
_TRAIL = bytes(range(0x80, 0xC0))


def common_prefixes(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array of `ids`, and for each but the first of its entries the common prefix with the one before."""
    n = len(ids)
    _, rank = np.unique(ids, return_inverse=True)
    levels, step = [], 1
    while True:
        levels.append(rank.astype(np.int32))
        if int(rank.max(initial=0)) == n - 1 or step >= n:
            break
        key = rank * np.int64(n + 1)
        key[: n - step] += rank[step:] + 1
        order = np.argsort(key, kind="stable")
        key = key[order]
        rank = np.empty(n, dtype=np.int64)
        rank[order] = np.concatenate(([0], np.cumsum(key[1:] != key[:-1])))
        step *= 2
    order = np.argsort(rank, kind="stable")
    a, b, length = order[:-1].copy(), order[1:].copy(), np.zeros(max(0, n - 1), dtype=np.int64)
    while levels:
        jump, ranks = 1 << (len(levels) - 1), levels.pop()
        inside = (a + jump <= n) & (b + jump <= n)
        same = inside & (ranks[np.minimum(a, n - 1)] == ranks[np.minimum(b, n - 1)])
        for x in (a, b, length):
            x += jump * same
    return order, length


def intervals(common: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows of (length, first, last, parent) for the intervals of suffixes with a common prefix of `least` or more, and the innermost interval of each
    suffix (-1: none).  `common[j]` is the common prefix of the suffixes j and j + 1 of the order.
    """
    made: list[list[int]] = []
    inner = np.full(len(common) + 1, -1, dtype=np.int64)
    edges = np.flatnonzero(np.diff(np.concatenate(([0], common >= least, [0])).astype(np.int8)))
    for begin, end in zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True):
        open_, before = [], 0
        for j, now in enumerate([*common[begin:end].tolist(), 0], begin):
            top, first, child = open_[-1] if open_ else -1, j, -1
            while open_ and made[open_[-1]][0] > now:
                child = open_.pop()
                made[child][2], first = j, made[child][1]
                if open_ and made[open_[-1]][0] >= now:
                    made[child][3], child = open_[-1], -1
            if now and (not open_ or made[open_[-1]][0] < now):
                made.append([now, first, -1, -1])
                open_.append(len(made) - 1)
                if child >= 0:
                    made[child][3] = open_[-1]
            inner[j] = open_[-1] if now > before else top
            before = now
    return np.array(made, dtype=np.int64).reshape(-1, 4), inner


@dataclass(frozen=True)
class Repeats:
    """A text's suffix order, the intervals of its repeats, which of them are maximal, and how far the maximal repeat reaches that starts at each place."""

    order: np.ndarray
    found: np.ndarray
    maximal: np.ndarray
    reach: np.ndarray
    longest: int  # of any length

    def covered(self, least: int) -> int:
        """Words inside maximal repeats of `least` or more words."""
        start = np.flatnonzero(self.reach >= least)
        edges = np.zeros(len(self.reach) + 1, dtype=np.int64)
        np.add.at(edges, start, 1)
        np.add.at(edges, start + self.reach[start], -1)
        return int((np.cumsum(edges)[:-1] > 0).sum())

    def listed(self) -> list[tuple[int, list[int]]]:
        """(length, places) of the maximal repeats."""
        return [(int(n), sorted(self.order[a : b + 1].tolist())) for n, a, b, _ in self.found[self.maximal]]


def repeats(ids: np.ndarray, least: int = MIN_REPEAT) -> Repeats:
    """The repeats of `least` or more words."""
    n = len(ids)
    order, common = common_prefixes(ids) if n > 1 else (np.arange(n), np.empty(0, dtype=np.int64))
    found, inner = intervals(common, least)
    left = np.where(order > 0, ids[order - 1], -1) if n else ids
    changes = np.concatenate(([0], np.cumsum(left[1:] != left[:-1]))) if n else ids
    maximal = changes[found[:, 2]] > changes[found[:, 1]]
    # A run that all its occurrences continue to the left lies inside the longer one that starts before it; its own places take the next shorter maximal one.
    worth = np.zeros(len(found) + 1, dtype=np.int64)
    for i in np.argsort(found[:, 0], kind="stable"):
        worth[i] = found[i, 0] if maximal[i] else worth[found[i, 3]]
    reach = np.zeros(n, dtype=np.int64)
    reach[order] = worth[inner]
    return Repeats(order, found, maximal, reach, int(common.max(initial=0)))


def measure(text: bytes | None) -> tuple[int, int, int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, covered words, longest repeat."""
    text = text or b""
    words = text.split()
    chars = len(text.translate(None, _BLANKS + _TRAIL))
    symbols = len(text.translate(None, _NOT_SYMBOL))
    seen: set[bytes] = set()
    dup = 0
    for line in text.split(b"\n"):
        if line and not line.isspace():
            if line in seen:
                dup += 1
            else:
                seen.add(line)
    number: dict[bytes, int] = {}
    said = repeats(np.fromiter((number.setdefault(w, len(number)) for w in words), dtype=np.int64, count=len(words)))
    return len(words), chars, symbols, dup, said.covered(WINDOW), said.covered(MIN_REPEAT), said.longest


def judge(docs: DataFrame, max_cover: float = MAX_COVER, max_repeat: int = MAX_REPEAT) -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_covered_words, longest_repeat, base_failed, kept) for every row of `docs`."""
    columns = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_covered_words", "longest_repeat")

    def make() -> Callable[..., list]:
        def work(ids, texts):
            made = [measure(t) for t in as_bytes(texts)]
            failed = [m[0] < MIN_WORDS or 100 * m[4] > 30 * m[0] for m in made]
            kept = [not f and m[5] <= max_cover * m[0] and m[6] <= max_repeat for f, m in zip(failed, made, strict=True)]
            return [ids, *([m[i] for m in made] for i in range(len(columns))), failed, kept]

        return work

    return map_columns(docs, ["doc_id", "text"], f"doc_id long, {', '.join(f'{c} long' for c in columns)}, base_failed boolean, kept boolean", make)
