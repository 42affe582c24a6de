"""Hierarchical packing of token ids into sequences of several lengths.

A document longer than the longest window gives whole windows; what is left of it is
routed to the smallest tier that holds it. Tiers are packed from the longest down: the
largest piece opens a window, gaps take the largest pieces of the same or shorter tiers
that fit, and a gap that nothing fits is closed by cutting the smallest longer piece.
Every window is thus full, and what remains at a task's end is laid out in powers of two,
so no sequence needs padding. Packing runs where the rows are, on a bounded buffer, without a shuffle; a
task that runs again gives the same sequences. The sequences of a tier, over all tasks, are then dealt into step groups of equal
token counts, by the running number of each task's sequences: only a tier's last group may be short.

Defined results: a null or empty text is its end id alone; repeated rows are packed each;
an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right, insort

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Bounded, Splitter, by_batch, id_text, shared, stored, texts

#: Windows of each tier, the longest first.
TIERS = (2048, 1024, 512, 256)
END_ID = 1
#: Rows of tasks' counts that are sent to all.
TASKS = 200_000


class WordIds:
    """Token ids of whole texts by a public tokenizer file, through a cache of words.

    The file's rules are NFC, lower case by character and a split that never joins words,
    so a word's ids do not depend on its neighbours. Texts with characters for which
    Python's lower case or normal form may differ, or with the strings of special tokens,
    go to the library whole.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.split = Splitter(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")  # fixed value: the file's split
        self.words = Bounded(self._word, 400_000)
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # fixed values: bytes that stand for themselves in the file
        hidden = [b for b in range(256) if b not in shown]
        self.letters = {b: chr(256 + i) for i, b in enumerate(hidden)}

    def _library(self, text: str) -> bytes:
        return np.array(self.whole.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _word(self, word: str) -> bytes:
        """One word by the file's merges alone."""
        letters = word if word.isascii() else word.encode().decode("latin-1")
        return np.array([t.id for t in self.whole.model.tokenize(letters.translate(self.letters))], "<u4").tobytes()

    def encode(self, text: str) -> bytes:
        if "<|" in text or not self.split.is_plain(text):
            return self._library(text)
        return b"".join(map(self.words.__getitem__, self.split(text.lower())))


class Packer:
    """Fills windows from pieces (document, start, ids); ``ready`` holds finished sequences."""

    def __init__(self, tiers: tuple[int, ...] = TIERS, buffer: int = 4096):
        self.tiers, self.buffer = tuple(sorted(tiers, reverse=True)), buffer
        self.pool: list[tuple[int, int]] = []  # (length, key), sorted
        self.piece: dict[int, tuple] = {}
        self.keys = 0
        self.ready: list[tuple[int, list[tuple]]] = []

    def _hold(self, doc: object, start: int, ids: bytes) -> None:
        self.keys += 1
        self.piece[self.keys] = (doc, start, ids)
        insort(self.pool, (len(ids) // 4, self.keys))

    def add(self, doc: object, ids: bytes) -> None:
        most, n = self.tiers[0], len(ids) // 4
        full = n // most * most
        for i in range(0, full, most):
            self.ready.append((most, [(doc, i, ids[4 * i : 4 * (i + most)])]))
        if full < n:
            self._hold(doc, full, ids[4 * full :])
        if len(self.pool) >= self.buffer:
            self.pack()

    def _take(self, at: int) -> tuple:
        return self.piece.pop(self.pool.pop(at)[1])

    def _fill(self, cap: int, opened: list[tuple]) -> bool:
        """Adds pieces until the window is full; False if the pool ran dry."""
        gap = cap - sum(len(p[2]) // 4 for p in opened)
        while gap:
            if not self.pool:
                return False
            at = bisect_right(self.pool, (gap, 1 << 62)) - 1
            if at >= 0:
                part = self._take(at)
            else:
                doc, start, ids = self._take(0)
                part = doc, start, ids[: 4 * gap]
                self._hold(doc, start + gap, ids[4 * gap :])
            opened.append(part)
            gap -= len(part[2]) // 4
        return True

    def pack(self) -> None:
        """Packs what the pool holds; an unfinished window goes back to the pool."""
        while self.pool:
            longest = self.pool[-1][0]
            cap = min(t for t in self.tiers if t >= longest)
            opened = [self._take(len(self.pool) - 1)]
            if self._fill(cap, opened):
                self.ready.append((cap, opened))
            else:
                for part in opened:
                    self._hold(*part)
                return

    def finish(self) -> None:
        """Lays the rest out in windows whose lengths are powers of two."""
        self.pack()
        rest = sum(n for n, _ in self.pool)
        while rest:
            cap = min(self.tiers[0], 1 << (rest.bit_length() - 1))
            opened: list[tuple] = []
            self._fill(cap, opened)
            self.ready.append((cap, opened))
            rest -= cap


def pack(docs: DataFrame, path: str, tiers: tuple[int, ...] = TIERS, end_id: int = END_ID, group_tokens: int = 1 << 16, keep_ids: bool = False) -> DataFrame:
    """One row a piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, tier, step_group; with ``keep_ids`` also ids."""
    last = np.array([end_id], "<u4").tobytes()
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "tier", "nth"] + ["ids"] * keep_ids

    def run(batches):
        from pyspark import TaskContext

        words = shared(("word_ids", path), lambda: WordIds(path))
        packer, first = Packer(tiers), TaskContext.get().partitionId() << 40
        made, in_tier = 0, {}

        def rows():
            nonlocal made
            out = {k: [] for k in names}
            for cap, parts in packer.ready:
                seen, offset = in_tier.get(cap, 0), 0
                in_tier[cap] = seen + 1
                for (doc, total), start, ids in parts:
                    row = doc, start, len(ids) // 4, zlib.crc32(ids), total, first + made, offset, cap, seen
                    for k, v in zip(names, (*row, ids), strict=False):
                        out[k].append(v)
                    offset += len(ids) // 4
                made += 1
            packer.ready.clear()
            return out

        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), texts(batch), strict=True):
                ids = words.encode(text) + last
                packer.add((doc, len(ids) // 4), ids)
                if len(packer.ready) >= 2048:
                    yield rows()
        packer.finish()
        if packer.ready:
            yield rows()

    return grouped(stored(by_batch(id_text(docs), run, ", ".join(f"{k} {'binary' if k == 'ids' else 'long'}" for k in names))), group_tokens)


def grouped(packed: DataFrame, group_tokens: int) -> DataFrame:
    """Puts step_group, one number for each tier and group, in place of nth, the number of a sequence in its task and tier."""
    task = F.shiftright("sequence_id", 40).alias("task")
    # A row for each task and tier.
    counts = packed.groupBy(task, "tier").agg((F.max("nth") + 1).alias("n"))
    before = F.sum("n").over(Window.partitionBy("tier").orderBy("task").rowsBetween(Window.unboundedPreceding, -1))
    counts = stored(counts.select("task", "tier", F.coalesce(before, F.lit(0)).alias("before")))
    out = packed.withColumn("task", task).join(F.broadcast(counts) if counts.count() <= TASKS else counts, ["task", "tier"])
    group = F.shiftleft(F.col("tier"), 40) + F.floor((F.col("before") + F.col("nth")) * F.col("tier") / F.lit(group_tokens)).cast("long")
    columns = [group.alias("step_group") if c == "nth" else F.col(c) for c in packed.columns]
    return out.select(*columns)
