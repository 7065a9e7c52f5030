"""Token counts of a unigram model, by dynamic programming shared along a trie of pre-tokens.

The best split of a pre-token extends the best splits of its prefixes. Pre-tokens with a common prefix share
those: the distinct pre-tokens of a batch go into a trie, each node of which gets its forward score and token
count once, from its parent's; the nodes where pre-tokens end hold their counts.

The vocabulary given has ranks, no probabilities, so scores are made of ranks (see Unigram): counts are those of the
best splits under these scores and equal no library's. Distinct pre-tokens are of a batch; a worker keeps what it has
counted.
"""

from __future__ import annotations

import math
from collections import Counter
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.llm.bpe import TwoGenerations
from audience.llm.common import batch, ship, table

VOCABULARY = "piece_bpe_32k.model"
SPACE = "▁"
#: Pre-tokens whose counts a worker keeps.
KEPT_WORDS = 800_000


class Unigram:
    """Pieces of a public vocabulary; the score of a piece falls with the logarithm of its rank.

    The file has ranks, not probabilities, and nothing is trained here: a piece of rank r counts as 1 / (r + 10).
    A character that no piece covers becomes one byte token for each byte of its UTF-8.
    """

    def __init__(self, path: str | None = None):
        from audience import _tokenizer_assets
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path or _tokenizer_assets.path(VOCABULARY))
        self.scores: dict[str, float] = {}
        for i in range(model.get_piece_size()):
            if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i)):
                self.scores[model.id_to_piece(i)] = -math.log(len(self.scores) + 10.0)
        self.byte_score = -math.log(len(self.scores) + 10.0)
        self.root: dict = {}
        for piece, score in self.scores.items():
            node = self.root
            for c in piece[:-1]:
                node = node.setdefault(c, [None, {}])[1]
            node.setdefault(piece[-1], [None, {}])[0] = score
        self.counts = TwoGenerations(KEPT_WORDS)

    def forward(self, words: list[str]) -> list[int]:
        """Tokens of the best split of each of the words, which are distinct and sorted.

        Of splits with equal scores the one with fewer tokens counts. A node keeps (score, tokens) of its prefix
        and the pieces that have begun on the way to it, with what stood before them.
        """
        out, last = [], ""
        path = [(0.0, 0, ())]  # the nodes from the root to the end of the last word
        for word in words:
            depth, most = 0, min(len(word), len(last))
            while depth < most and word[depth] == last[depth]:
                depth += 1
            del path[depth + 1 :]
            for c in word[depth:]:
                path.append(self._step(path[-1], c))
            out.append(path[-1][1])
            last = word
        return out

    def _step(self, parent: tuple, c: str) -> tuple:
        score, tokens, begun = parent
        best, fewest, now = None, 0, []
        for inner, s, n in (*begun, (self.root, score, tokens)):
            if (hit := inner.get(c)) is not None:
                value, deeper = hit
                if value is not None:
                    value += s
                    if best is None or value > best or (value == best and n + 1 < fewest):
                        best, fewest = value, n + 1
                if deeper:
                    now.append((deeper, s, n))
        if c not in self.scores:
            size = len(c.encode("utf-8", "surrogatepass"))
            value = score + size * self.byte_score
            if best is None or value > best or (value == best and tokens + size < fewest):
                best, fewest = value, tokens + size
        return best, fewest, now

    def count(self, texts: list[str | None]) -> list[tuple[int, int]]:
        """(tokens, pre-tokens) of each text: pre-tokens are its words, with the mark of a space before each."""
        found = [Counter((t or "").split()) for t in texts]
        known: dict[str, int] = {}
        new = []
        for w in set().union(*found) if found else ():
            if (n := self.counts.find(w)) is None:
                new.append(w)
            else:
                known[w] = n
        new.sort()
        for w, n in zip(new, self.forward([SPACE + w for w in new])):
            known[w] = n
            self.counts.put(w, n)
        return [(sum([known[w] * k for w, k in f.items()]), sum(f.values())) for f in found]


@lru_cache(maxsize=2)
def unigram(path: str | None) -> Unigram:
    return Unigram(path)


class _Count:
    def __init__(self, path):
        self.path = path

    def __call__(self, batches):
        model = unigram(self.path)
        schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("n_pretokens", pa.int64())])
        for b in batches:
            yield batch(schema, b.column(0), *(zip(*model.count(b.column(1).to_pylist())) if b.num_rows else ([], [])))


def token_counts(docs: DataFrame, path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, n_pretokens of every row; null, empty and blank texts have none; repeats stay repeated."""
    ship(docs.sparkSession)
    return docs.select(F.col(id_col).cast("bigint"), F.col(text_col).cast("string")).mapInArrow(_Count(path), "doc_id bigint, n_tokens bigint, n_pretokens bigint")


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's unigram token count."""
    return token_counts(table(spark, sf_dir, "documents"))
