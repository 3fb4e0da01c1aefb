"""Token counts under a unigram model, with pre-tokens in a shared trie.

A pre-token is a run of non-blank characters with a word mark in front. Its count is the number of
pieces on its best path: the piece scores' greatest sum, the fewest pieces among equals. Forward
scores depend on the characters up to a point alone, so they are kept in the nodes of a trie:
distinct pre-tokens of a partition are inserted as they come, each shared prefix is scored
once, and the terminal node stores the pre-token's count. Texts then add up the stored counts.

Pieces are those of a public vocabulary file; a piece's score is minus the log of its rank
(a Zipf prior), for the file's own ranks are merge ranks, not probabilities, and tokenizers are
not trained here. A character that no piece covers counts as its UTF-8 bytes.

Every partition works alone: there is no shuffle, and a trie is dropped when it holds
``trie_nodes`` nodes, so memory is bounded however many words there are. Longer pre-tokens than
``long_word`` are scored along a plain path, each time they come, and nothing of them is kept.

Defined results: null and blank texts have no pre-tokens and no tokens; of paths with equal scores and equal numbers of
pieces the count is the same; repeated rows get equal results; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from functools import cache
from operator import mul

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_er.llm.arrow import text_batches, values

MARK = "▁"


class Unigram:
    """Pieces with scores, as an automaton that follows a text and knows the pieces that end at each character.

    A state stands for the longest suffix read that begins some piece; ``ending[state]`` lists
    (length, score) of the pieces that end there.
    """

    def __init__(self, pieces: dict[str, float], unknown: float) -> None:
        self.pieces, self.unknown = pieces, unknown
        self.next: list[dict[str, int]] = [{}]
        self.ending: list[list[tuple[int, float]]] = [[]]
        self.fall = [0]
        for piece, score in pieces.items():
            at = 0
            for c in piece:
                to = self.next[at].get(c)
                if to is None:
                    to = self.next[at][c] = len(self.next)
                    self.next.append({})
                    self.ending.append([])
                    self.fall.append(0)
                at = to
            self.ending[at].append((len(piece), score))
        layer = list(self.next[0].values())
        while layer:
            below = []
            for at in layer:
                for c, to in self.next[at].items():
                    self.fall[to] = self.step(self.fall[at], c)
                    self.ending[to] += self.ending[self.fall[to]]
                    below.append(to)
            layer = below

    def step(self, state: int, c: str) -> int:
        while True:
            to = self.next[state].get(c)
            if to is not None:
                return to
            if not state:
                return 0
            state = self.fall[state]

    def extend(self, c: str, state: int, best: list[tuple[float, int]]) -> tuple[float, int]:
        """Best (score, minus pieces) up to character c, given those of all shorter prefixes and the state after c."""
        found = None
        for n, s in self.ending[state]:
            score, pieces = best[-n]
            now = (score + s, pieces - 1)
            if found is None or now > found:
                found = now
        if c not in self.pieces:
            size = len(c.encode("utf-8", "surrogatepass"))
            score, pieces = best[-1]
            now = (score + size * self.unknown, pieces - size)
            if found is None or now > found:
                found = now
        return found

    def count(self, word: str) -> int:
        """Forward pass over one word alone; what the trie must agree with."""
        best, state = [(0.0, 0)], 0
        for c in word:
            state = self.step(state, c)
            best.append(self.extend(c, state, best))
        return -best[-1][1]


class CountingTrie:
    """Pre-tokens with shared prefixes. A node has children, its forward score and its automaton state."""

    def __init__(self, model: Unigram, nodes: int, long_word: int) -> None:
        self.model, self.most, self.long_word = model, nodes, long_word
        self.clear()

    def clear(self) -> None:
        start = self.model.step(0, MARK)
        zero = (0.0, 0)
        self.children: list[dict[str, int]] = [{}]
        self.score = [self.model.extend(MARK, start, [zero])]
        self.state = [start]
        self.first = [zero, self.score[0]]
        self.terminal: dict[str, int] = {}

    def add(self, words: list[str]) -> None:
        """Insert new words; only what lies below the longest known prefix is scored."""
        model, children, scores, states = self.model, self.children, self.score, self.state
        for w in words:
            node, best = 0, self.first.copy()
            for c in w:
                child = children[node].get(c)
                if child is None:
                    state = model.step(states[node], c)
                    child = children[node][c] = len(children)
                    children.append({})
                    states.append(state)
                    scores.append(model.extend(c, state, best))
                best.append(scores[child])
                node = child
            self.terminal[w] = -scores[node][1]

    def total(self, words: Counter[str]) -> int:
        """Tokens of a bag of words."""
        total, held = 0, self.terminal
        if max(map(len, words), default=0) > self.long_word:
            total = sum(n * self.model.count(MARK + w) for w, n in words.items() if len(w) > self.long_word)
            words = {w: n for w, n in words.items() if len(w) <= self.long_word}
        fresh = [w for w in words if w not in held]
        if len(self.children) + sum(map(len, fresh)) <= self.most:
            self.add(fresh)
            return total + sum(map(mul, words.values(), map(held.__getitem__, words)))
        # no room for them all: the trie starts anew, and again whenever it is full
        self.clear()
        for w, n in words.items():
            if len(self.children) + len(w) > self.most:
                self.clear()
            if w not in self.terminal:
                self.add([w])
            total += n * self.terminal[w]
        return total


@cache
def vocabulary(path: str | None = None) -> Unigram:
    """The unigram model of a sentence-piece file; default: the 32k vocabulary installed on every node."""
    from spark_er import _tokenizer_assets
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path or _tokenizer_assets.path("piece_bpe_32k.model"))
    plain = [i for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))]
    total = math.log(sum(1 / r for r in range(1, len(plain) + 1)))
    pieces = {sp.id_to_piece(i): -math.log(r) - total for r, i in enumerate(plain, 1)}
    return Unigram(pieces, 2 * min(pieces.values()))


def _count(path: str | None, nodes: int, long_word: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = CountingTrie(vocabulary(path), nodes, long_word)
        for b in batches:
            n_words, n_tokens, distinct = [], [], []
            for text in values(b.column(b.num_columns - 1)):
                words = Counter((text or "").split())
                n_words.append(words.total())
                n_tokens.append(trie.total(words))
                distinct.append(len(words))
            cols = [b.column(i) for i in range(b.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*cols, *(pa.array(x, pa.int64()) for x in (n_words, distinct, n_tokens))], names=[*b.schema.names[:-1], "n_words", "n_distinct", "n_tokens"])

    return run


def count_tokens(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", vocabulary_path: str | None = None, trie_nodes: int = 1_000_000, long_word: int = 64) -> DataFrame:
    """``doc_id, n_words, n_distinct, n_tokens``, one row per row of ``docs``."""
    text_batches(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(_count(vocabulary_path, trie_nodes, long_word), "doc_id long, n_words long, n_distinct long, n_tokens long")
