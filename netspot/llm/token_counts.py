"""Token counts under a unigram vocabulary by dynamic programming over a shared trie of pre-tokens.

A pre-token's best segmentation is the one with the largest sum of log probabilities of its pieces. Scores
run forward: the best score of a prefix follows from the best scores of its own shorter prefixes, so two
pre-tokens with a common beginning have the same scores there. Distinct pre-tokens are therefore put into a
trie; each node is one byte further than its parent, is scored once when it is made, and keeps the number
of pieces of its best segmentation. The node at which a pre-token ends gives its count.

Each worker keeps its trie between batches and starts a new one at ``MAX_NODES`` nodes, so memory is bounded
and nothing is shuffled. The vocabulary comes from a public file of ranks; an entry's log probability is that
of a Zipf law over its rank. Ties go to fewer pieces. Single bytes are all in the vocabulary.

The scores are not fitted to the corpus: that would be to train a tokenizer.

Null and empty texts have no tokens. Very long texts and pre-tokens are counted whole. Repeated rows count each, an empty table
gives an empty result, and extra columns of any name are not looked at.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from netspot.llm.bpe import load_ranks
from netspot.llm.common import texts_of
from netspot.shipping import ship

MAX_NODES = 1_000_000
REMEMBER = 300_000  # pre-tokens whose counts a worker remembers before the older ones go
LONGEST = 256  # bytes; longer pre-tokens are scored by themselves and not kept


def unigram_scores(ranks: dict[bytes, int], offset: float = 2.7) -> dict[bytes, float]:
    """Log probabilities by Zipf's law over the ranks."""
    total = math.log(sum(1 / (r + offset) for r in ranks.values()))
    return {k: -math.log(r + offset) - total for k, r in ranks.items()}


class ScoreTrie(dict):
    """Trie of pre-tokens; every node has the best forward score and number of pieces of the prefix it stands for.

    As a dict it remembers the counts of pre-tokens, the older half of them apart. Nodes are numbers; ``child`` leads from a
    node and a byte to the next one."""

    def __init__(self, scores: dict[bytes, float]):
        super().__init__()
        self.scores = scores
        self.longest = max(map(len, scores), default=1)
        self.older: dict[str, int] = {}
        self.made = 0
        self.reset()

    def reset(self) -> None:
        """Drops all nodes; counts stay, as they do not depend on them."""
        self.child: dict[int, int] = {}
        self.score, self.pieces = [0.0], [0]

    def step(self, piece: bytes, end: int, score: list[float], pieces: list[int]) -> tuple[float, int]:
        """Best score of the first ``end`` bytes, and its number of pieces, from those of all shorter prefixes."""
        self.made += 1
        get, top, fewest = self.scores.get, -math.inf, 0
        for start in range(max(0, end - self.longest), end):
            s = get(piece[start:end])
            if s is not None:
                s += score[start]
                if s > top or s == top and pieces[start] + 1 < fewest:
                    top, fewest = s, pieces[start] + 1
        return top, fewest

    def walk(self, piece: bytes) -> int:
        """Pieces of the best segmentation; makes the nodes that are not there yet."""
        score, pieces = [0.0], [0]
        if len(piece) > LONGEST:
            for end in range(1, len(piece) + 1):
                s, n = self.step(piece, end, score, pieces)
                score.append(s)
                pieces.append(n)
            return pieces[-1]
        if len(self.score) >= MAX_NODES:
            self.reset()
        node = 0
        for end, byte in enumerate(piece, 1):
            key = node << 8 | byte
            node = self.child.get(key, 0)
            if not node:
                s, n = self.step(piece, end, score, pieces)
                node = self.child[key] = len(self.score)
                self.score.append(s)
                self.pieces.append(n)
            score.append(self.score[node])
            pieces.append(self.pieces[node])
        return pieces[-1]

    def __missing__(self, token: str) -> int:
        n = self.older.get(token)
        if n is None:
            n = self.walk(token.encode())
        if len(token) <= LONGEST:
            if len(self) >= REMEMBER:
                self.older = dict(self)
                self.clear()
            self[token] = n
        return n


_TRIES: dict[int, ScoreTrie] = {}  # a trie holds the scores, so their id stays theirs


def count_tokens(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, n_pretokens, n_bytes of every whole text; narrow, no shuffle."""
    shared = ship(docs.sparkSession).sparkContext.broadcast(unigram_scores(load_ranks(ranks_path)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = _TRIES.get(id(shared.value))
        if trie is None:
            _TRIES.clear()
            trie = _TRIES[id(shared.value)] = ScoreTrie(shared.value)
        find = regex.compile(pattern).findall
        for b in batches:
            texts = texts_of(b, text_col)
            tokens, pretokens = [], []
            for t in texts:
                parts = find(t)
                tokens.append(sum(map(trie.__getitem__, parts)))
                pretokens.append(len(parts))
            yield pa.RecordBatch.from_arrays([b.column(id_col), pa.array(tokens, pa.int64()), pa.array(pretokens, pa.int64()), pa.array([len(t.encode()) for t in texts], pa.int64())], ["doc_id", "n_tokens", "n_pretokens", "n_bytes"])

    return docs.select(id_col, text_col).mapInArrow(run, "doc_id long, n_tokens long, n_pretokens long, n_bytes long")
