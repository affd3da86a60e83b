"""Operator 1: token counts by dynamic programming over a trie of pre-tokens.

A pre-token is a run without white space, with the vocabulary's word mark before it.
Distinct pre-tokens are inserted in a trie. A node's forward score, the best sum of
log-probabilities of pieces that spell the way to it, is computed once, when the node
is made, from its ancestors; all pre-tokens with that prefix share it. The node where
a pre-token ends stores the number of pieces of that best spelling, its count.

Pieces come from a public vocabulary file, nothing is trained: a piece of rank k has
the Zipf log-probability -log(k + 2.7), and what no piece spells costs a byte piece
for each UTF-8 byte. Ties take the fewer pieces. These scores stand in for trained ones:
the counts are those of the method under them, as the column scores says.

A pre-token that is longer than any piece by far shares no prefix worth keeping: its
scores are computed the same way over a window of the longest piece, outside the trie.

Nulls: a null text has no pre-tokens, 0 tokens; a null doc_id stays null. Repeated rows
each give a row; an empty table none. Other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spectext.llm.common import text_or_empty

RESULT_SCHEMA = "doc_id long, n_words long, n_tokens long, n_chars long, scores string"
SCORES = "zipf by rank"
MARK = "▁"
#: Nodes before a worker's trie starts anew; counts don't depend on it.
TRIE_NODES = 1_500_000
#: Longer pre-tokens aren't inserted.
TRIE_CHARS = 256


def unigram_pieces(name: str = "piece_bpe_32k.model") -> dict[str, float]:
    """piece -> log-probability, from a public vocabulary's order."""
    from spectext import _tokenizer_assets
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(name))
    plain = [i for i in range(model.get_piece_size()) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i))]
    # Scores of this kind of vocabulary are minus the rank; single characters follow the merges.
    plain.sort(key=lambda i: (-model.get_score(i), i))
    return {model.id_to_piece(i): -math.log(rank + 2.7) for rank, i in enumerate(plain)}


class PieceTrie(dict):
    """Maps a pre-token to its number of pieces; a miss inserts it."""

    def __init__(self, pieces: dict[str, float], limit: int = TRIE_NODES):
        super().__init__()
        self.pieces, self.limit = pieces, limit
        self.longest = max(map(len, pieces), default=1)
        self.byte = min(pieces.values(), default=0.0) - 2.0
        self.begin()

    def begin(self) -> None:
        self.clear()
        self.children: list[dict[str, int]] = [{}]
        self.score, self.count = [0.0], [0]

    def alone(self, spelled: str) -> int:
        """Pieces of the best spelling, in memory bounded by the longest piece."""
        keep, pieces = self.longest + 1, self.pieces
        score, count = [0.0] * keep, [0] * keep  # of the places before, by their number modulo keep
        for end, char in enumerate(spelled, 1):
            n_bytes = len(char.encode("utf-8", "surrogatepass"))
            best, fewest = score[(end - 1) % keep] + self.byte * n_bytes, count[(end - 1) % keep] + n_bytes
            for start in range(max(0, end - self.longest), end):
                p = pieces.get(spelled[start:end])
                if p is not None:
                    s, c = score[start % keep] + p, count[start % keep] + 1
                    if s > best or s == best and c < fewest:
                        best, fewest = s, c
            score[end % keep], count[end % keep] = best, fewest
        return count[len(spelled) % keep]

    def __missing__(self, word: str) -> int:
        if len(word) > TRIE_CHARS:
            return self.alone(MARK + word)
        if len(self.children) > self.limit:
            self.begin()
        spelled, children, score, count, pieces = MARK + word, self.children, self.score, self.count, self.pieces
        path = [0]
        for end, char in enumerate(spelled, 1):
            below = children[path[-1]]
            node = below.get(char)
            if node is None:
                n_bytes = len(char.encode("utf-8", "surrogatepass"))
                best, fewest = score[path[-1]] + self.byte * n_bytes, count[path[-1]] + n_bytes
                for start in range(max(0, end - self.longest), end):
                    p = pieces.get(spelled[start:end])
                    if p is not None:
                        s, c = score[path[start]] + p, count[path[start]] + 1
                        if s > best or s == best and c < fewest:
                            best, fewest = s, c
                node = below[char] = len(children)
                children.append({})
                score.append(best)
                count.append(fewest)
            path.append(node)
        self[word] = count[path[-1]]
        return self[word]


@lru_cache(maxsize=1)
def _trie(name: str) -> PieceTrie:
    return PieceTrie(unigram_pieces(name))


def token_counts(documents: DataFrame, vocabulary: str = "piece_bpe_32k.model") -> DataFrame:
    """One row per document: its pre-tokens, pieces and code points, over the whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = _trie(vocabulary)
        for batch in batches:
            found = []
            for text in batch.column(1):
                whole = text.as_py()
                words = whole.split()
                found.append((len(words), sum(map(trie.__getitem__, words)), len(whole)))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([f[k] for f in found], pa.int64()) for k in range(3)), pa.array([SCORES] * len(found))], names=["doc_id", "n_words", "n_tokens", "n_chars", "scores"])

    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(run, RESULT_SCHEMA)
