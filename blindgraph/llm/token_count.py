"""Token counts without tokens: Aho-Corasick matches feed a Viterbi pass that carries only
the best score and its number of pieces.

Tie rule of the tokenizer: a later candidate replaces the best one for an end position only
if its score is strictly greater, and candidates come by rising start, so of equal scores
the one with the longest last piece wins.
"""

from __future__ import annotations

from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import pieces as P


LOW = float("-inf")


class Counter:
    def __init__(self, vocabulary: P.Vocabulary) -> None:
        self.vocabulary = vocabulary
        self.find = vocabulary.splitter().findall
        self.machine = ahocorasick.Automaton()
        for i in vocabulary.matchable:
            self.machine.add_word(vocabulary.pieces[i], (len(vocabulary.pieces[i]), vocabulary.scores[i]))
        self.machine.make_automaton()
        self.single = {vocabulary.pieces[i] for i in vocabulary.matchable if len(vocabulary.pieces[i]) == 1}
        self.unk = vocabulary.unk_score
        self.fallback = bool(vocabulary.byte_ids)
        self.known: dict[str, tuple[int, float]] = {}

    def word(self, w: str) -> tuple[int, float]:
        """(tokens, score) of the best path over one stretch. The machine gives the matches
        by rising end and, at one end, the longest first."""
        if not self.single.issuperset(w):
            return self._word_with_unknown(w)
        best, count = [0.0] + [LOW] * len(w), [0] * (len(w) + 1)
        for end, (n, score) in self.machine.iter(w):
            begin, end = end + 1 - n, end + 1
            s = best[begin] + score
            if s > best[end]:
                best[end], count[end] = s, count[begin] + 1
        return count[-1], best[-1]

    def _word_with_unknown(self, w: str) -> tuple[int, float]:
        """The same where some characters are no piece: those get the unknown score, and as
        many tokens as they have bytes."""
        found: dict[int, list[tuple[int, float]]] = {}
        for end, match in self.machine.iter(w):
            found.setdefault(end, []).append(match)
        best, count = [0.0], [0]
        for at, c in enumerate(w):
            top, tokens = LOW, 0
            for n, score in found.get(at, ()):
                s = best[at + 1 - n] + score
                if s > top:
                    top, tokens = s, count[at + 1 - n] + 1
            if c not in self.single and best[at] + self.unk > top:
                top, tokens = best[at] + self.unk, count[at] + (len(c.encode()) if self.fallback else 1)
            best.append(top)
            count.append(tokens)
        return count[-1], best[-1]

    def text(self, text: str | None) -> tuple[int, float]:
        n, score, known = 0, 0.0, self.known
        for w in self.find(self.vocabulary.normalized(text or "")):
            got = known.get(w)
            if got is None:
                got = self.word(w)
                if len(w) <= P.CACHED_LENGTH:
                    if len(known) >= P.CACHE:
                        known.clear()
                    known[w] = got
            n += got[0]
            score += got[1]
        return n, score


def count_tokens(docs: DataFrame, vocabulary: P.Vocabulary, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, score), one row per row of docs. A null or empty text has no
    tokens and score 0; null ids and repeated rows are kept; an empty table gives an empty
    result. Other columns are ignored, whatever their names."""
    given = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = Counter(given.value)
        for b in batches:
            got = [counter.text(x.as_py()) for x in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([n for n, _ in got], pa.int64()), pa.array([s for _, s in got], pa.float64())], names=["doc_id", "n_tokens", "score"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("t")).mapInArrow(run, "doc_id long, n_tokens long, score double")
