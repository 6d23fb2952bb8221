"""Token counts by a Viterbi search that carries the best score and its number of pieces, and no path.

A unigram vocabulary (pieces and scores) is matched by an Aho-Corasick automaton; each match ends a step of the
dynamic program. Tie rule: matches are tried by growing start and only a better score replaces, so of equal scores the
one with the longest last piece stays. A character without a piece of its own costs the least score less 10 and counts as its
UTF-8 bytes if the vocabulary has byte pieces, else as 1. Scores are added in double precision.
A vocabulary with the space mark only at the start of pieces has no step across one, so that counts of words add up
and are remembered.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import cache

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

from graphfold.llm.piece_codec import MARK, REMEMBERED
from graphfold.llm.tokenizers import model_path


class Counter:
    def __init__(self, pieces: list[tuple[str, float]], byte_pieces: bool):
        self.find = ahocorasick.Automaton()
        for p, score in pieces:
            if p and p not in self.find:
                self.find.add_word(p, (len(p), score))
        self.find.make_automaton()
        self.single = {p for p, _ in pieces if len(p) == 1}
        self.unknown = min((s for _, s in pieces), default=0.0) - 10.0
        self.byte_pieces = byte_pieces
        self.by_word = not any(MARK in p.lstrip(MARK) for p, _ in pieces)
        self.known: dict[str, int] = {}

    def best(self, s: str) -> tuple[float, int]:
        """Score and number of pieces of the best split of a normalised text."""
        score, count = [0.0] + [-math.inf] * len(s), [0] * (len(s) + 1)
        # the automaton gives ends in order and the longest match of an end first: smallest start first
        hits, strange = self.find.iter(s) if len(self.find) else iter(()), not self.single.issuperset(s)
        done = 0
        for end, (size, x) in hits:
            if strange and end > done:
                self._unknown(s, score, count, done, end)
                done = end
            v = score[end + 1 - size] + x
            if v > score[end + 1]:
                score[end + 1], count[end + 1] = v, count[end + 1 - size] + 1
        if strange:
            self._unknown(s, score, count, done, len(s))
        return score[-1], count[-1]

    def _unknown(self, s: str, score: list[float], count: list[int], lo: int, hi: int) -> None:
        """Steps over characters lo .. hi - 1 that have no piece of their own, after all matches that end there."""
        for e in range(lo, hi):
            if s[e] not in self.single and (v := score[e] + self.unknown) > score[e + 1]:
                score[e + 1] = v
                count[e + 1] = count[e] + (len(s[e].encode("utf-8", "surrogatepass")) if self.byte_pieces else 1)

    def count(self, text: str | None) -> int:
        """Number of tokens of a text: spaces become the mark, one mark comes first."""
        if not text:
            return 0
        s = MARK + text.replace(" ", MARK)
        if not self.by_word or MARK * 2 in s or s[-1] == MARK or MARK in text:
            return self.best(s)[1]
        words, known, total = s[1:].split(MARK), self.known, 0
        for w in words:
            c = known.get(w)
            if c is None:
                if len(known) > REMEMBERED:
                    known.clear()
                c = known[w] = self.best(MARK + w)[1]
            total += c
        return total


@cache
def counter(path: str) -> Counter:
    """The model's ordinary pieces with their scores, read as a unigram vocabulary."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    ids = range(sp.get_piece_size())
    plain = [i for i in ids if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
    return Counter([(sp.id_to_piece(i), sp.get_score(i)) for i in plain], any(sp.is_byte(i) for i in ids))


class _Count:
    def __init__(self, path: str):
        self.path = path

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = counter(self.path)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.count(t.as_py()) for t in b.column(1)], pa.int64())], names=["doc_id", "n_tokens"])


def token_counts(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens of every row of docs (doc_id, text, ...); null and empty texts have 0."""
    return docs.select("doc_id", "text").mapInArrow(_Count(path or model_path()), "doc_id long, n_tokens long")
