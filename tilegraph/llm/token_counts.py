"""Token counts of a unigram tokenizer without building its tokens.

Matches of the vocabulary come from an Aho-Corasick automaton; a dynamic
programme over end positions carries the best score and the number of pieces on
that best path. Ties go to the earlier start, as the tokenizer's strict
comparison decides; characters outside the vocabulary cost the lowest score less
ten and count as their UTF-8 bytes. Blanks become the mark U+2581 and every mark
opens a word, so words are counted alone and their counts remembered.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MARK = "▁"
UNKNOWN_PENALTY = 10.0
_MOST_WORDS = 1_000_000


def unigram_vocabulary(model_path: str | None = None) -> list[tuple[str, float]]:
    """(piece, score) in the file's order; a piece's score is minus the log of its rank.

    The public piece file is ordered by frequency; Zipf's law gives the scores.
    """
    from tilegraph import _tokenizer_assets
    import sentencepiece

    pieces = sentencepiece.SentencePieceProcessor(model_file=model_path or _tokenizer_assets.path("piece_bpe_32k.model"))
    return [(pieces.id_to_piece(i), -math.log(i + 2)) for i in range(pieces.get_piece_size())]


class UnigramCounter:
    """Piece counts of single words; the vocabulary must hold the 256 byte pieces."""

    def __init__(self, vocabulary: list[tuple[str, float]]):
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        for piece, score in vocabulary:
            if piece:
                self.automaton.add_word(piece, (len(piece), score))
        self.automaton.make_automaton()
        self.single = {p for p, _ in vocabulary if len(p) == 1}
        self.unknown = min(s for _, s in vocabulary) - UNKNOWN_PENALTY

    def word(self, word: str) -> int:
        best, pieces, unknown, single = [0.0], [0], self.unknown, self.single
        ends = 0
        top, count = -math.inf, 0
        for end, (length, score) in self.automaton.iter(word):
            while ends < end:  # no more matches end here
                char = word[ends]
                if char not in single and best[ends] + unknown > top:
                    top, count = best[ends] + unknown, pieces[ends] + len(char.encode("utf-8", "surrogatepass"))
                best.append(top)
                pieces.append(count)
                ends += 1
                top = -math.inf
            start = end + 1 - length
            score += best[start]
            if score > top:
                top, count = score, pieces[start] + 1
        for char in word[ends:]:
            if char not in single and best[ends] + unknown > top:
                top, count = best[ends] + unknown, pieces[ends] + len(char.encode("utf-8", "surrogatepass"))
            best.append(top)
            pieces.append(count)
            ends += 1
            top = -math.inf
        return pieces[-1]


class _Known(dict):
    def __init__(self, counter: UnigramCounter):
        super().__init__()
        self.counter = counter

    def __missing__(self, word: str) -> int:
        n = self.counter.word(MARK + word)
        if len(word) <= 64:
            if len(self) > _MOST_WORDS:
                self.clear()
            self[word] = n
        return n


@lru_cache(maxsize=2)
def known_words(model_path: str | None = None) -> _Known:
    return _Known(UnigramCounter(unigram_vocabulary(model_path)))


def count_text(text: str | None, known: _Known) -> int:
    """Pieces of a whole text; null and empty texts have none."""
    if not text:
        return 0
    marked = text.replace(" ", MARK)
    words = marked.split(MARK)
    return sum(map(known.__getitem__, words[1:] if marked[0] == MARK else words))


def _count(model_path: str | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = known_words(model_path)
        for b in batches:
            n = [count_text(t, known) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64())], names=["doc_id", "n_tokens"])

    return run


def token_counts(docs: DataFrame, model_path: str | None = None) -> DataFrame:
    """(doc_id, n_tokens) of every row, over the whole text.

    Repeated rows are counted each, further columns are ignored, an empty table
    gives an empty result. No row leaves its partition.
    """
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_count(model_path), "doc_id long, n_tokens long")


def op9_token_counts(spark, sf_dir: str) -> DataFrame:
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
