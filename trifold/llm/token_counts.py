"""Token counts under a unigram vocabulary, without making tokens.

An Aho-Corasick automaton lists every vocabulary piece that ends at each place of a
word; dynamic programming keeps two numbers a place, the best score and the number of
pieces on the best path.  Ties follow the unigram model of the ``tokenizers`` library: a
path is replaced only by a strictly better one, and longer pieces are tried first; a
place that no single-character piece covers is an unknown piece of its own, scored by the
least score less a fixed penalty; neighbouring unknown pieces count as one.

Words are independent: the pieces are split before the mark that stands for a space.
The scores of the vocabulary are whole numbers, so sums are exact in any order, and each
worker remembers the counts of the words it has seen (a bounded number).

Words of more than ``LONG`` characters keep only as many places as the longest piece has, so
that a very long text without spaces takes memory of about its own size.

Defined results: null and empty texts have 0 tokens and score 0; everything else follows
from the text alone, so repeated rows get equal rows and ties equal counts; a null doc_id
stays null; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MARK = "▁"
UNKNOWN_PENALTY = 10.0
MEMORY = 300_000
#: Longest word whose places are all kept.
LONG = 10_000
VOCABULARY = "piece_bpe_32k.model"


def vocabulary_path(name: str = VOCABULARY) -> str:
    from trifold import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pieces_of(path: str) -> list[tuple[str, float]]:
    """Normal pieces of a public vocabulary and their scores, after the unknown one."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    normal = [(model.id_to_piece(i), model.get_score(i)) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_byte(i) or model.is_unknown(i) or model.is_unused(i))]
    return [("<unk>", 0.0), *normal]


class Counter:
    def __init__(self, pieces: list[tuple[str, float]]):
        import ahocorasick

        self.machine = ahocorasick.Automaton()
        for piece, score in pieces[1:]:
            self.machine.add_word(piece, (len(piece), score))
        self.machine.make_automaton()
        self.unknown = min((s for _, s in pieces), default=0.0) - UNKNOWN_PENALTY
        self.longest = max((len(p) for p, _ in pieces[1:]), default=1)
        self.single = {p for p, _ in pieces[1:] if len(p) == 1}
        self.seen: dict[str, tuple[float, int]] = {}

    def word(self, word: str) -> tuple[float, int]:
        """Best score and piece count of one marked word."""
        n = len(word)
        if n > LONG:
            return self._long(word)
        least = float("-inf")
        best, count, unknown = [least] * (n + 1), [0] * (n + 1), [False] * (n + 1)
        best[0] = 0.0
        ends: list[list[tuple[int, float]]] = [[] for _ in range(n)]
        for end, found in self.machine.iter(word):
            ends[end].append(found)
        for end in range(n):
            top, number, un = least, 0, False
            for length, score in ends[end]:
                start = end + 1 - length
                if best[start] + score > top:
                    top, number, un = best[start] + score, count[start] + 1, False
            if word[end] not in self.single and best[end] + self.unknown > top:
                top, number, un = best[end] + self.unknown, count[end] + (not unknown[end]), True
            best[end + 1], count[end + 1], unknown[end + 1] = top, number, un
        return best[n], count[n]

    def _long(self, word: str) -> tuple[float, int]:
        """As ``word``, with the last places only."""
        least, ring = float("-inf"), self.longest + 1
        best, count, unknown = [least] * ring, [0] * ring, False
        best[0] = 0.0
        matches = self.machine.iter(word)
        following = next(matches, None)
        for end, character in enumerate(word):
            top, number, un = least, 0, False
            while following is not None and following[0] == end:
                length, score = following[1]
                at = (end + 1 - length) % ring
                if best[at] + score > top:
                    top, number, un = best[at] + score, count[at] + 1, False
                following = next(matches, None)
            at = end % ring
            if character not in self.single and best[at] + self.unknown > top:
                top, number, un = best[at] + self.unknown, count[at] + (not unknown), True
            at = (end + 1) % ring
            best[at], count[at], unknown = top, number, un
        return best[len(word) % ring], count[len(word) % ring]

    def text(self, text: str | None) -> tuple[float, int]:
        if not text:
            return 0.0, 0
        score = total = 0
        seen = self.seen
        words = text.split(" ")
        if not words[0]:
            words.pop(0)  # a text that starts with the mark gets no other one
        elif words[0][0] == MARK:
            got = self._marked(words.pop(0)[1:])
            score, total = got
        for w in words:
            got = seen.get(w)
            if got is None and len(w) > LONG:
                got = self.word(MARK + w) if MARK not in w else self._marked(w)  # not remembered
            elif got is None:
                got = self.word(MARK + w) if MARK not in w else self._marked(w)
                if len(seen) >= MEMORY:
                    seen.clear()
                seen[w] = got
            score += got[0]
            total += got[1]
        return float(score), total

    def _marked(self, w: str) -> tuple[float, int]:
        """A word that holds the mark itself splits before each of them."""
        parts = [self.word(MARK + x) for x in w.split(MARK)]
        return sum(p[0] for p in parts), sum(p[1] for p in parts)


@lru_cache(maxsize=2)
def counter(path: str) -> Counter:
    return Counter(pieces_of(path))


def token_counts(docs: DataFrame, vocabulary: str) -> DataFrame:
    """(doc_id, n_tokens, score) of whole texts."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = counter(vocabulary)
        for batch in batches:
            got = [own.text(x.as_py()) for x in batch["text"]]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array([n for _, n in got], pa.int64()), pa.array([s for s, _ in got], pa.float64())], names=["doc_id", "n_tokens", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(count, "doc_id long, n_tokens long, score double")
