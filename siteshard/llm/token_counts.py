"""Count-only Viterbi over a unigram vocabulary.

An Aho-Corasick automaton enumerates the vocabulary pieces that end at each character; dynamic programming carries the best
score and the number of pieces, never the pieces. Ties are settled as the tokenizers library's unigram model does: among
equal scores the piece that starts first, and an unknown character, only tried where no one-character piece fits, last.
Unknown characters count one piece per UTF-8 byte (byte fallback).
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from siteshard.llm.common import CACHE_BYTES, pin, small_batches, values, worker_cache

SPACE = "▁"
UNKNOWN_PENALTY = 10.0
#: Bytes that a word remembered takes, longest word that is remembered.
ENTRY, LONG_WORD = 260, 64


def zipf_vocabulary(model_path: str) -> list[tuple[str, float]]:
    """Pieces of a SentencePiece model file with log probabilities by Zipf's law over their ranks: the file's own scores are merge ranks."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_path)
    many = model.get_piece_size()
    norm = math.log(sum(1 / (r + 10) for r in range(many)))
    return [(model.id_to_piece(r), -math.log(r + 10) - norm) for r in range(many)]


class Counter:
    """Counts the pieces of words; one per worker."""

    def __init__(self, vocabulary: list[tuple[str, float]], unknown: int = 0) -> None:
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        for piece, score in dict(reversed(vocabulary)).items():
            if piece:
                self.automaton.add_word(piece, (len(piece), score))
        self.automaton.make_automaton()
        self.unknown = min(s for _, s in vocabulary) - UNKNOWN_PENALTY
        self.known: dict[str, tuple[int, float]] = {}

    def best(self, word: str) -> tuple[int, float]:
        """Pieces and score of the best segmentation of a word with its space mark."""
        score, count = [0.0], [0]
        matches = self.automaton.iter(word)
        at, match = next(matches, (-1, None))
        for end, char in enumerate(word):
            top, pieces, single = None, 0, False
            while at == end:  # longest, so first starting, first
                length, own = match
                candidate = own + score[end + 1 - length]
                single |= length == 1
                if top is None or candidate > top:
                    top, pieces = candidate, count[end + 1 - length] + 1
                at, match = next(matches, (-1, None))
            if not single:
                candidate = self.unknown + score[end]
                if top is None or candidate > top:
                    top, pieces = candidate, count[end] + len(char.encode("utf-8", "replace"))
            score.append(top)
            count.append(pieces)
        return count[-1], score[-1]

    def text(self, text: str) -> tuple[int, float]:
        """Pieces and score of a text: blanks become space marks, one is put before a text that has none there, and each mark starts a word."""
        if not text:
            return 0, 0.0
        words = text.replace(SPACE, " ").split(" ")
        if words[0] == "":
            del words[0]
        known, pieces, total = self.known, 0, 0.0
        for word in words:
            got = known.get(word)
            if got is None:
                got = self.best(SPACE + word)
                if len(word) <= LONG_WORD:
                    if len(known) * ENTRY > CACHE_BYTES:
                        known.clear()
                    known[word] = got
            pieces += got[0]
            total += got[1]
        return pieces, total


def count_tokens(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, log_prob (rounded to 6 places) per row of docs, pinned.

    A null or empty text has 0 tokens; any length is counted whole. Ids may be null or repeat: each row is counted for itself.
    Columns of docs beside the two named are not read. An empty table gives an empty result.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = worker_cache(f"unigram{model_path}")
        if "counter" not in kept:
            kept["counter"] = Counter(zipf_vocabulary(model_path))
        for batch in batches:
            got = [kept["counter"].text(t or "") for t in values(batch.column("text"))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([g[0] for g in got], pa.int64()), pa.array([round(g[1], 6) for g in got], pa.float64())], names=["doc_id", "n_tokens", "log_prob"])

    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.col(f"`{text_col}`").cast("string").alias("text"))
    with small_batches(docs.sparkSession):
        return pin(own.mapInArrow(run, "doc_id long, n_tokens long, log_prob double"))
