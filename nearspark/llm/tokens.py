"""Token counts by the whole-token shortcut.

Pieces of the vocabulary never hold a space mark after another character (checked), so no merge crosses the point before
a run of space marks and each pre-token, a run of marks with the characters up to the next, is encoded by itself.
Vocabulary strings that are proved to encode alone as one token are counted by a look-up; the library merges the rest,
each distinct string once while the table of results has room. Null text counts as empty, very long ones are read in full;
every row gives one row, repeated rows too. An empty table gives an empty result; columns beside doc_id and text are not read.
"""

from __future__ import annotations

from functools import cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import empty_text, map_text, texts

MARK = "▁"
#: Merged strings that a worker remembers; beyond that they are merged each time.
ROOM, LONGEST = 200_000, 64


class Counter(dict):
    """Pre-token (its first mark left out) -> number of tokens."""

    def __init__(self, path: str) -> None:
        import sentencepiece

        super().__init__()
        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = [self.model.id_to_piece(i) for i in range(self.model.get_piece_size())]
        self.independent = not any(MARK in p.lstrip(MARK) for p in pieces)
        self.proved = self.prove(pieces)
        self.update(dict.fromkeys(self.proved, 1))
        self.room = len(self) + ROOM

    def prove(self, pieces: list[str]) -> list[str]:
        words = [p[1:] for p in pieces if p.startswith(MARK) and len(p) > 1 and not p[1:].startswith(MARK)]
        return [w for w, ids in zip(words, self.model.encode(words), strict=True) if len(ids) == 1]

    def __missing__(self, word: str) -> int:
        n = len(self.model.encode(word))
        if len(word) <= LONGEST and len(self) < self.room:
            self[word] = n
        return n

    def count(self, text: str) -> int:
        if not text:
            return 0
        if not self.independent:
            return len(self.model.encode(text))
        words = text.replace(MARK, " ").split(" ")
        if "" not in words:
            return sum(map(self.__getitem__, words))
        n = marks = 0
        for word in words:
            if word:
                n += self[" " * marks + word]
                marks = 0
            else:
                marks += 1
        return n + (0 if not marks else 1 if marks == 1 else self[" " * (marks - 1)])


@cache
def counter(path: str) -> Counter:
    return Counter(path)


def model_path(name: str) -> str:
    from nearspark import _tokenizer_assets

    return _tokenizer_assets.path(name)


def count_tokens(docs: DataFrame, model: str = "piece_bpe_32k.model", limit: int = 4096) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit."""

    def make():
        count = counter(model_path(model)).count
        return lambda batch: {"doc_id": batch.column("doc_id"), "n_bytes": batch.column("n_bytes"), "n_tokens": [count(t) for t in texts(batch)]}

    sized = empty_text(docs).withColumn("n_bytes", F.octet_length("text").cast("long"))
    return map_text(sized, "doc_id long, n_bytes long, n_tokens long", make).withColumn("over_limit", F.col("n_tokens") > limit)
