"""Token counts of a unigram vocabulary without making the tokens.

An Aho-Corasick automaton lists every vocabulary piece in a word, and dynamic
programming over places carries, for the best way to each place, its score and its
number of pieces, and nothing to walk back by.  Ties go the tokenizer's way: of equal scores the piece that
begins first stays.  A character that no piece of one character covers is an
unknown, at ten less than the least score; neighbouring unknowns fuse, and with
byte fallback they count as their bytes.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

SPACE = "▁"
#: How far an unknown lies below the least score.
UNKNOWN = 10.0


def load_pieces(model_path: str) -> list[tuple[str, float]]:
    """Pieces and scores of a sentencepiece file, in the order of ids."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_path)
    return [(model.id_to_piece(k), model.get_score(k)) for k in range(model.get_piece_size())]


class PieceCounter:
    """Counts pieces of texts under a unigram vocabulary.

    Texts are prepared as by a word-start mark: one before the text and one for
    every space.  Words begin at a mark that follows another character; no piece
    holds a mark elsewhere than in front or among marks alone, so each word is
    counted on its own and its count kept, at most ``most`` of them.
    """

    def __init__(self, pieces: list[tuple[str, float]], byte_fallback: bool = True, most: int = 1_000_000):
        import ahocorasick

        self.lowest = min(s for _, s in pieces) - UNKNOWN
        self.byte_fallback = byte_fallback and all(f"<0x{k:02X}>" in {p for p, _ in pieces} for k in range(256))
        self.machine = ahocorasick.Automaton()
        for piece, score in pieces:
            if piece:
                self.machine.add_word(piece, (len(piece), score))
        self.machine.make_automaton()
        self.most, self.memo = most, {}
        if any(SPACE in p[1:] and p.strip(SPACE) for p, _ in pieces):
            raise ValueError("pieces must not span words")

    def word(self, word: str) -> tuple[int, float]:
        """Pieces and score of the best segmentation; no piece is made.

        Matches come by their end, those that begin first before the others, so a later one
        replaces the best way to its end only if its score is higher.
        """
        n, lowest, fallback = len(word), self.lowest, self.byte_fallback
        score, count, known, single = [0.0] + [None] * n, [0] * (n + 1), [True] * (n + 1), [False] * (n + 1)
        settled = 0

        def settle(to: int) -> None:
            """A place that no piece of one character ends at may be reached by an unknown character as well."""
            s = score[to - 1] + lowest
            if score[to] is None or s > score[to]:
                added = len(word[to - 1].encode()) if fallback else int(known[to - 1])
                score[to], count[to], known[to] = s, count[to - 1] + added, False

        for end, (size, s) in self.machine.iter(word):
            end += 1
            while settled < end - 1:
                settled += 1
                if not single[settled]:
                    settle(settled)
            at = end - size
            s += score[at]
            old = score[end]
            if old is None or s > old:
                score[end], count[end], known[end] = s, count[at] + 1, True
            if size == 1:
                single[end] = True
        while settled < n:
            settled += 1
            if not single[settled]:
                settle(settled)
        return count[n], score[n]

    def count(self, text: str | None) -> tuple[int, float]:
        """Pieces and score of a whole text; null or empty has none."""
        if not text:
            return 0, 0.0
        memo = self.memo
        marked = text.replace(SPACE, " ")
        parts = marked.split(" ")
        if "" in parts:  # runs of spaces are words of marks
            parts = self._marked_words(marked)
        else:
            parts = [SPACE + p for p in parts]
        found = list(map(memo.get, parts))
        if None in found:
            if len(memo) >= self.most:
                memo.clear()
            for k, part in enumerate(parts):
                if found[k] is None:
                    found[k] = memo.get(part) or self.word(part)
                    if len(part) < 200:
                        memo[part] = found[k]
        counts, scores = zip(*found)
        return sum(counts), sum(scores)

    @staticmethod
    def _marked_words(text: str) -> list[str]:
        """Words with all the marks before them; a run of marks belongs to what follows."""
        out, held = [], ""
        for k, part in enumerate(text.split(" ")):
            held += SPACE
            if part:
                out.append(held + part)
                held = ""
        return out + [held] * bool(held)


_COUNTERS: dict[tuple, PieceCounter] = {}


def token_counts(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_tokens, score`` of every whole text (null: empty, without tokens).

    Repeated rows and null ids are counted each; of segmentations with equal scores the
    tokenizer's is counted; no rows give none; further columns are left out.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if model_path not in _COUNTERS:
            _COUNTERS[model_path] = PieceCounter(load_pieces(model_path))
        count = _COUNTERS[model_path].count
        for batch in batches:
            found = [count(t.as_py()) for t in batch.column(1)]
            n, score = np.array([x for x, _ in found], np.int64), np.array([s for _, s in found], np.float64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n), pa.array(score)], ["doc_id", "n_tokens", "score"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, n_tokens long, score double")
