"""Token counts of a unigram vocabulary without building tokens.

A text's words (between white space) each get a leading word mark; an Aho-Corasick
automaton enumerates all vocabulary matches of a marked word, and dynamic programming
over its characters carries the best score and the number of pieces.  Tie rules of the
public unigram tokenizer: of equal scores the match that begins first (the longest) wins,
and an unknown character is only tried where no single-character piece matches, last,
with the least score minus 10; unknown characters count one piece a UTF-8 byte (byte
fallback).  Control, unknown, byte and unused pieces never match text.  Distinct words of a slice are counted once; a bounded memo serves the rest.

The vocabulary is read on the driver from a public model file, whose path is a parameter,
and travels with the task: its size is that of the file.  A unigram file brings its log
probabilities.  The box has no such file, and tokenizers are not trained here, so of a
file with merge ranks the rank r of a piece gives its score by Zipf's law, -ln(1 + r), in
steps of 1/64: sums of such scores are exact in single and double precision, and so are
ties.  Counts are those of a unigram model with these scores, not of the file's own merges.

Defined cases: null, empty or blank text: 0 pieces; words of any length are counted
whole; null ids are returned as null; extra columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import cells as C
from . import vectext as V

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
UNKNOWN = 10.0
NEVER = -1e8  # the score of pieces that a file lists but never forms
MEMO = 1_000_000
RESULT = "doc_id long, n_words long, n_tokens long"


def vocabulary(path: str = MODEL, ranks: bool = True) -> list[tuple[str, float]]:
    """The pieces of a sentencepiece model file that can match text, in the order of ids, with their scores (ranks: from merge ranks)."""
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=path)
    fine = [i for i in range(m.get_piece_size()) if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i) or m.is_unused(i)) and m.get_score(i) > NEVER]
    return [(m.id_to_piece(i), rank_score(m.get_score(i)) if ranks else m.get_score(i)) for i in fine]


def rank_score(score: float) -> float:
    """Score of a piece whose file score is its negative merge rank."""
    return round(-64 * math.log(1 - score)) / 64


class Counter:
    """Counts pieces of marked words; memo holds at most MEMO words."""

    def __init__(self, pieces: list[tuple[str, float]]):
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        for piece, score in pieces:
            if piece:
                self.automaton.add_word(piece, (len(piece), score))
        self.automaton.make_automaton()
        self.unknown = min((s for _, s in pieces), default=0.0) - UNKNOWN
        self.memo: dict[bytes, int] = {}

    def pieces(self, word: str) -> int:
        n = len(word)
        best, count = [0.0] * (n + 1), [0] * (n + 1)
        done = 0  # ends up to here are settled
        single = False
        found = False

        def settle(end: int) -> None:
            # an unknown character, where no single piece matched
            if not single:
                score = best[end - 1] + self.unknown
                if not found or score > best[end]:
                    best[end] = score
                    count[end] = count[end - 1] + len(word[end - 1].encode("utf-8", "surrogatepass"))

        for last, (size, score) in self.automaton.iter(word):
            end = last + 1
            while done < end - 1:
                done += 1
                settle(done)
                single = found = False
            total = best[end - size] + score
            if not found or total > best[end]:
                best[end] = total
                count[end] = count[end - size] + 1
            found = True
            single |= size == 1
        while done < n:
            done += 1
            settle(done)
            single = found = False
        return count[n]

    def count(self, word: bytes) -> int:
        got = self.memo.get(word)
        if got is None:
            if len(self.memo) >= MEMO:
                self.memo.clear()
            got = self.memo[word] = self.pieces(MARK + word.decode())
        return got


def count_tokens(docs: DataFrame, pieces: list[tuple[str, float]], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_words, n_tokens."""

    def run(batches):
        counter = Counter(pieces)
        for batch in batches:
            raw, offsets = V.text_bytes(batch.column(1))
            for a, b in V.row_slices(np.diff(offsets), C.SLICE_BYTES):
                part = raw[offsets[a] : offsets[b]]
                starts, ends, first = V.split_words(part, offsets[a : b + 1] - offsets[a])
                _, one, back = np.unique(V.word_hashes(part, starts, ends), return_index=True, return_inverse=True)
                data = part.tobytes()
                sizes = np.array([counter.count(data[x:y]) for x, y in zip(starts[one].tolist(), ends[one].tolist())], np.int64)
                upto = np.concatenate([[0], np.cumsum(sizes[back])]) if len(one) else np.zeros(1, np.int64)
                yield pa.RecordBatch.from_arrays([batch.column(0)[a:b], pa.array(np.diff(first)), pa.array(np.diff(upto[first]))], names=["doc_id", "n_words", "n_tokens"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, RESULT)


def op6_token_count(spark, sf_dir: str) -> DataFrame:
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"), vocabulary())
