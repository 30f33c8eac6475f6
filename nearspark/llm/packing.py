"""Sum-of-squares online packing of token streams into windows of fixed length.

Each partition packs its documents in their order. A document's full windows stand alone; its rest goes to the fill level
that makes the sum of the squared counts of partly filled windows, kept in an array by level, smallest. At the end of a
partition, or when `open_windows` are open, rests are cut to fill the gaps of fuller windows. The one window that then stays
partly filled is handed on: those of GATHER partitions are packed together in a small second step, and what is left there is
cut into power-of-two sequences, which need no padding. So padding does not grow with the number of partitions.

Null text is an empty document: one token, the end mark. Very long texts give many full windows and are never cut short. Every
row gives its pieces, repeated rows too; an empty table gives an empty result. Columns beside doc_id and text are not read.
"""

from __future__ import annotations

import base64
import os
import re
import zlib
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, empty_text, stored, texts, tidy

WINDOW = 2048
#: Partitions whose last windows are packed together.
GATHER = 256
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


@cache
def tokenizer(name: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"  # one task, one core
    from nearspark import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path(name))


#: Letters, digits and spaces below U+0250 have had their Unicode categories for decades, so that every library splits such
#: text alike; others, and very long runs, go to the reference library.
ODD = re.compile(r"[^\x00-\u024f\u1e00-\u206f]|\s{500}|\S{5000}")


@cache
def ids_of(name: str):
    """Text -> ids as the reference library gives them. Its vocabulary read as ranks is encoded four times as fast."""
    from nearspark import _tokenizer_assets
    import tiktoken

    slow = tokenizer(name)
    encode = lambda text: np.array(slow.encode(text, add_special_tokens=False).ids, np.uint32)
    path = _tokenizer_assets.path(name.replace(".json", ".tiktoken"))
    if not os.path.exists(path):
        return encode
    with open(path, "rb") as file:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, file)}
    added = {t.content: i for i, t in slow.get_added_tokens_decoder().items()}
    fast = tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=added)
    return lambda text: encode(text) if ODD.search(text) else fast.encode_to_numpy(text, allowed_special="all")


class Packer:
    """Pieces are (doc, start, ids, doc_tokens); a closed window becomes rows of SCHEMA."""

    def __init__(self, first_sequence: int, window: int = WINDOW, open_windows: int = 4096) -> None:
        self.window, self.most, self.next = window, open_windows, first_sequence
        self.count = np.zeros(window + 1, np.int64)  # open windows by fill level; level 0 and the full level stay 0
        self.at_level: list[list[list]] = [[] for _ in range(window + 1)]
        self.rows: list[tuple] = []
        self.opened = 0

    def add(self, doc: int, ids: np.ndarray) -> None:
        n, start = len(ids), 0
        while n - start >= self.window:
            self.close([(doc, start, ids[start : start + self.window], n)])
            start += self.window
        if start < n:
            self.place((doc, start, ids[start:], n))
            if self.opened > self.most:
                self.flush()

    def place(self, piece: tuple) -> None:
        size = len(piece[2])
        # growing a window from level h to h + size changes the sum by 2 (count[h + size] - count[h] + 1)
        change = 2 * (self.count[size:] - self.count[: self.window + 1 - size] + 1)
        change[self.count[: self.window + 1 - size] == 0] = np.iinfo(np.int64).max
        change[0] = 2 * self.count[size] + 1
        if self.count[self.window - size]:  # a full window is no longer counted
            change[self.window - size] = 1 - 2 * self.count[self.window - size]
        level = len(change) - 1 - int(np.argmin(change[::-1]))  # of equal ones the fullest
        held = []
        if level:
            held = self.at_level[level].pop()
            self.count[level] -= 1
            self.opened -= 1
        held.append(piece)
        self.put(held, level + size)

    def put(self, held: list, level: int) -> None:
        if level == self.window:
            self.close(held)
        elif level:
            self.at_level[level].append(held)
            self.count[level] += 1
            self.opened += 1

    def flush(self) -> None:
        """Cut the emptiest windows to fill the fullest; one partly filled window stays open at most."""
        left = [(level, held) for level in range(1, self.window) for held in self.at_level[level]]
        self.at_level = [[] for _ in range(self.window + 1)]
        self.count[:] = 0
        self.opened = 0
        low, high = 0, len(left) - 1
        while low < high:
            level, held = left[high]
            size, donor = left[low]
            doc, start, ids, n = donor.pop()
            take = min(len(ids), self.window - level)
            held.append((doc, start, ids[:take], n))
            if take < len(ids):
                donor.append((doc, start + take, ids[take:], n))
            left[low], left[high] = (size - take, donor), (level + take, held)
            low += size == take
            if level + take == self.window:
                self.close(held)
                high -= 1
        for level, held in left[low : high + 1]:
            self.put(held, level)

    def rest(self) -> list[tuple]:
        """The pieces of the one window that is left, which the packer gives up."""
        self.flush()
        held = [p for level in self.at_level for h in level for p in h]
        self.at_level = [[] for _ in range(self.window + 1)]
        self.count[:] = 0
        self.opened = 0
        return held

    def finish(self) -> None:
        """Cut what is left into sequences of powers of two."""
        held = self.rest()
        left = sum(len(p[2]) for p in held)
        while left:
            size, part = 1 << (left.bit_length() - 1), []
            left -= size
            while size:
                doc, start, ids, n = held.pop(0)
                take = min(size, len(ids))
                part.append((doc, start, ids[:take], n))
                if take < len(ids):
                    held.insert(0, (doc, start + take, ids[take:], n))
                size -= take
            self.close(part)

    def close(self, held: list) -> None:
        offset = 0
        for doc, start, ids, n in held:
            self.rows.append((doc, start, len(ids), zlib.crc32(np.ascontiguousarray(ids, "<u4").tobytes()), n, self.next, offset))
            offset += len(ids)
        self.next += 1

    def taken(self) -> list[tuple]:
        rows, self.rows = self.rows, []
        return rows


def pack(docs: DataFrame, model: str = "byte_bpe_50k.json", end_id: int = 1, window: int = WINDOW, open_windows: int = 4096, gather: int = GATHER) -> DataFrame:
    """One row per piece. Sequence ids are the partition's number times 2^32 and up, those of gathered windows lie above all
    of these, so that a task that is run again gives the same."""
    from pyspark.sql.pandas.types import to_arrow_schema

    fields = docs.sparkSession.createDataFrame([], f"{SCHEMA}, ids binary").schema
    arrow = to_arrow_schema(fields)

    def run(batches):
        part_id = TaskContext.get().partitionId()
        packer = Packer(part_id << 32, window, open_windows)
        ids_for, end = ids_of(model), np.array([end_id], "<u4")

        def out(rows):
            columns = list(zip(*rows, strict=True)) or [[] for _ in arrow]
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, arrow, strict=True)], schema=arrow)

        for batch in batches:
            for part in cut(batch, "text", 1 << 20):
                for doc, text in zip(part.column("doc_id").to_pylist(), texts(part), strict=True):
                    packer.add(doc, np.concatenate([ids_for(text), end]))
                yield out([(*r, None) for r in packer.taken()])
        held = packer.rest()
        yield out([(*r, None) for r in packer.taken()])
        yield out([(doc, start, len(ids), 0, n, part_id, k, np.ascontiguousarray(ids, "<u4").tobytes()) for k, (doc, start, ids, n) in enumerate(held)])
        tidy()

    def together(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["sequence_id", "offset"])
        packer = Packer((1 << 62) + (int(pdf["sequence_id"].iloc[0]) // gather << 32), window, open_windows)
        doc_ids = [None if pd.isna(d) else int(d) for d in pdf["doc_id"]]
        for doc, start, n, ids in zip(doc_ids, pdf["start"].tolist(), pdf["doc_tokens"].tolist(), pdf["ids"], strict=True):
            packer.place((doc, start, np.frombuffer(ids, "<u4"), n))
        packer.finish()
        found = pd.DataFrame(packer.taken(), columns=[f.name for f in fields][:-1])
        return found.astype({"doc_id": "Int64"})

    # one window a partition at most is left, so little is read and written again
    first = stored(empty_text(docs).mapInArrow(run, fields), "packed")
    group = F.floor(F.col("sequence_id") / gather).alias("g")
    last = first.where("ids IS NOT NULL").groupBy(group).applyInPandas(lambda key, pdf: together(pdf), SCHEMA)
    return first.where("ids IS NULL").drop("ids").unionAll(last)
