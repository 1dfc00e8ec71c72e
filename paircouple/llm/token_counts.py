"""Counts of unigram tokens, by a Viterbi pass that carries only a score and a count.

An Aho-Corasick automaton enumerates the vocabulary pieces that end at each character. For each end
the pass keeps the best score and the number of pieces on that path; no path is stored. Rules of the
exact tokenizer: at equal scores the earlier start wins; a character that is no piece by itself may
stand alone at the least score of the vocabulary minus UNKNOWN, and counts as its UTF-8 bytes when
the vocabulary has byte pieces (else as one). A space becomes the word mark and the text starts with
one. As no piece has a word mark after another character, text is cut before each run of marks and
the pieces' scores are whole numbers, so words can be counted alone and remembered.

Odd rows: a null or empty text has 0 tokens; repeated rows and null ids stay as they are; texts of
any length are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import ahocorasick
import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import pretokens
from .slices import mapped

MARK = "▁"
UNKNOWN = 10.0  # fixed value: what an unknown character costs beyond the least score
RUNS = regex.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
NONE = float("-inf")


class Counter:
    def __init__(self, pieces: dict[str, float], byte_pieces: bool) -> None:
        """pieces: the vocabulary's normal pieces with their scores."""
        self.automaton = ahocorasick.Automaton()
        for p, score in pieces.items():
            self.automaton.add_word(p, (len(p), score))
        self.automaton.make_automaton()
        self.single = frozenset(p for p in pieces if len(p) == 1)
        self.unknown = min(pieces.values(), default=0.0) - UNKNOWN
        self.byte_pieces = byte_pieces
        if any(MARK in p.lstrip(MARK) for p in pieces):
            raise ValueError("a piece has a word mark after another character: words can't be counted alone")
        self.known = pretokens.Remembered(lambda p: self.count_run(p.replace(" ", MARK)))

    def count_run(self, run: str) -> int:
        n = len(run)
        best, pieces = [0.0] + [NONE] * n, [0] * (n + 1)
        if self.single.issuperset(run):
            for end, (size, score) in self.automaton.iter(run):
                start = end + 1 - size
                if (s := best[start] + score) > best[end + 1]:
                    best[end + 1], pieces[end + 1] = s, pieces[start] + 1
            return pieces[n]
        found: list[list[tuple[int, float]]] = [[] for _ in range(n)]
        for end, match in self.automaton.iter(run):
            found[end].append(match)
        for end, matches in enumerate(found):
            for size, score in matches:
                start = end + 1 - size
                if (s := best[start] + score) > best[end + 1]:
                    best[end + 1], pieces[end + 1] = s, pieces[start] + 1
            if run[end] not in self.single and (s := best[end] + self.unknown) > best[end + 1]:
                best[end + 1], pieces[end + 1] = s, pieces[end] + (len(run[end].encode()) if self.byte_pieces else 1)
        return pieces[n]

    def count(self, text: str) -> int:
        if not text:
            return 0
        if MARK in text or not pretokens.plain(text):
            return sum(map(self.count_run, RUNS.findall(MARK + text.replace(" ", MARK))))
        return sum(map(self.known.__getitem__, pretokens.keys(text)))


@lru_cache(maxsize=2)
def counter(path: str) -> Counter:
    """The counter of a sentencepiece file's pieces; its scores are read as unigram scores."""
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=path)
    size = range(m.get_piece_size())
    return Counter({m.id_to_piece(i): float(m.get_score(i)) for i in size if not (m.is_byte(i) or m.is_control(i) or m.is_unknown(i) or m.is_unused(i))}, any(m.is_byte(i) for i in size))


def count_tokens(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and n_tokens of every whole text; a row for each row."""

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        c = counter(vocabulary)
        for pdf in batches:
            with pretokens.uncollected():
                n = np.fromiter((c.count(t or "") for t in pdf["text"].tolist()), np.int64, len(pdf))
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "n_tokens": n})

    kind = docs.schema[id_col].dataType.simpleString()
    return mapped(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")), rows, f"doc_id {kind}, n_tokens long")
