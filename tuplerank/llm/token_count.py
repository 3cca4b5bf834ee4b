"""Token counts without tokens: count-only Viterbi over a unigram vocabulary.

An Aho-Corasick automaton enumerates all vocabulary pieces in a word; a dynamic
programme keeps, for every position, only the best score and its number of pieces.
The tie rule is that of the reference tokenizer (unigram model with byte fallback):
of equal scores at one position the one whose last piece starts first wins; a
character that is no piece of its own costs ten less than the worst piece and
counts one token per byte. Words begin at each blank (written U+2581), so a word's
count does not depend on its neighbours and every distinct word is solved once.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BLANK = "▁"
UNKNOWN_PENALTY = 10.0


def read_pieces(path: str) -> list[tuple[str, float]]:
    """(piece, score) of a vocabulary file in id order."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    return [(model.id_to_piece(i), model.get_score(i)) for i in range(model.vocab_size())]


class Counter:
    """Counts tokens of texts under a unigram vocabulary."""

    def __init__(self, pieces: list[tuple[str, float]], cache: int = 500_000):
        import ahocorasick

        self.score = dict(pieces)
        self.floor = min(s for _, s in pieces) - UNKNOWN_PENALTY
        self.match = ahocorasick.Automaton()
        for piece, score in self.score.items():
            if piece:
                self.match.add_word(piece, (len(piece), score))
        self.match.make_automaton()
        self.known: dict[str, int] = {}
        self.cache = cache

    def word(self, word: str) -> int:
        """Pieces of the best segmentation of one word."""
        n = len(word)
        best: list[float] = [0.0] * (n + 1)
        count = [0] * (n + 1)
        ends = self.match.iter(word)
        at, found = next(ends, (n, None))
        for e in range(n):
            options = []
            while at == e:
                options.append(found)
                at, found = next(ends, (n, None))
            options.sort(key=lambda x: -x[0])
            top, many = None, 0
            for length, score in options:
                s = score + best[e + 1 - length]
                if top is None or s > top:
                    top, many = s, count[e + 1 - length] + 1
            if not options or options[-1][0] != 1:
                s = self.floor + best[e]
                if top is None or s > top:
                    top, many = s, count[e] + len(word[e].encode("utf-8", "surrogatepass"))
            best[e + 1], count[e + 1] = top, many
        return count[n]

    def text(self, text: str | None) -> int:
        """Tokens of a text; null and empty texts have none."""
        if not text:
            return 0
        words = text.replace(BLANK, " ").split(" ")
        known, total = self.known, 0
        for i, w in enumerate(words):
            if i == 0 and not w:
                continue  # the text starts with a blank of its own
            c = known.get(w)
            if c is None:
                c = self.word(BLANK + w)
                if len(w) <= 64:
                    if len(known) >= self.cache:
                        known.clear()
                    known[w] = c
            total += c
        return total


_COUNTERS: dict[str, Counter] = {}


def _counter(path: str) -> Counter:
    if path not in _COUNTERS:
        _COUNTERS[path] = Counter(read_pieces(path))
    return _COUNTERS[path]


def count_column(path: str, text: str = "text") -> Column:
    @F.pandas_udf("long")
    def viterbi(texts: pd.Series) -> pd.Series:
        tool = _counter(path)
        return pd.Series([tool.text(t if isinstance(t, str) else None) for t in texts], dtype="int64")

    return viterbi(F.col(text))


def count_tokens(docs: DataFrame, path: str, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, n_tokens) per row, whole texts; null and empty texts count 0.

    Repeated rows are counted alike; other columns are not read.
    """
    return docs.select(F.col(key), count_column(path, text).alias("n_tokens"))
