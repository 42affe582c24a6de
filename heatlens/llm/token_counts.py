"""Count-only Viterbi over a unigram vocabulary.

An Aho-Corasick automaton names every vocabulary piece that ends at each character; the
dynamic programme keeps, for each end, the best score, the count of tokens on that path
and no back pointers. The rules are those of the ``tokenizers`` library's unigram model:
the earliest start wins ties, a character without a piece of its own costs the lowest
score less 10 and counts as its UTF-8 bytes. The given vocabulary has pieces and scores of
its own; they are taken as they are, and all are whole numbers, so sums are exact.

No piece has a word mark after another character, so a text is scored by words, and words
are cached. Defined results: a null or empty text has no tokens and score 0; repeated rows
give repeated results; other columns are ignored.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from .common import Bounded, by_batch, id_text, shared, texts

MARK = "▁"


def read_pieces(path: str) -> list[tuple[str, float]]:
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=path)
    return [(m.id_to_piece(i), m.get_score(i)) for i in range(m.get_piece_size())]


class Counter:
    def __init__(self, pieces: list[tuple[str, float]]):
        import ahocorasick

        self.find = ahocorasick.Automaton()
        for piece, score in pieces:
            if MARK in piece.lstrip(MARK):
                raise ValueError(f"a piece joins words: {piece!r}")
            self.find.add_word(piece, (len(piece), score))
        self.find.make_automaton()
        self.unknown = min(s for _, s in pieces) - 10.0
        self.chunks = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
        self.cache = Bounded(self.best)

    def best(self, chunk: str) -> tuple[int, float]:
        """Tokens and score of the best path over one chunk."""
        n = len(chunk)
        score: list[float | None] = [None] * (n + 1)
        count = [0] * (n + 1)
        score[0] = 0.0
        ending: dict[int, list] = {}
        for end, match in self.find.iter(chunk):
            ending.setdefault(end + 1, []).append(match)
        for end in range(1, n + 1):
            top, tokens, single = None, 0, False
            for length, gain in sorted(ending.pop(end, ()), reverse=True):  # the earliest start first
                single |= length == 1
                if top is None or score[end - length] + gain > top:
                    top, tokens = score[end - length] + gain, count[end - length] + 1
            if not single and (top is None or score[end - 1] + self.unknown > top):
                top, tokens = score[end - 1] + self.unknown, count[end - 1] + len(chunk[end - 1].encode())
            score[end], count[end] = top, tokens
        return count[n], score[n]

    def count(self, text: str) -> tuple[int, float]:
        if not text:
            return 0, 0.0
        found = list(map(self.cache.__getitem__, self.chunks.findall(MARK + text.replace(" ", MARK))))
        return sum(n for n, _ in found), sum(s for _, s in found)


def count(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_chars, n_tokens, score of each whole text."""

    def run(batches):
        counter = shared(("unigram", path), lambda: Counter(read_pieces(path)))
        for batch in batches:
            all_texts = texts(batch)
            found = [counter.count(t) for t in all_texts]
            yield {"doc_id": batch.column(0), "n_chars": [len(t) for t in all_texts], "n_tokens": [n for n, _ in found], "score": [float(s) for _, s in found]}

    return by_batch(id_text(docs), run, "doc_id long, n_chars long, n_tokens long, score double")
