"""Helpers that several text operators share."""

from __future__ import annotations

import sys
import types
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space that separates words, and words: fixed values.
SPACE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def work_dir(spark: SparkSession) -> str:
    """A new folder under the cluster's shared checkpoint folder; a local run, as in tests, gets a temporary one where none is set."""
    top = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not top:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        import tempfile

        top = tempfile.mkdtemp(prefix="heatlens-")
        spark.sparkContext.setCheckpointDir(top)
    return f"{top.rstrip('/')}/heatlens-{uuid.uuid4().hex}"


def stored(df: DataFrame) -> DataFrame:
    """Cuts lineage: writes the rows as Parquet into the shared folder and reads them again."""
    path = work_dir(df.sparkSession)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: Objects that a Python worker keeps.
KEPT = 2


def shared(key: object, make: Callable[[], object]) -> object:
    """One object a Python worker and key, kept over tasks until others are used: a worker that goes on to other stages lets it go."""
    box = sys.modules.setdefault("_heatlens_worker", types.ModuleType("_heatlens_worker"))
    held = box.__dict__.setdefault("held", {})
    held[key] = held.pop(key) if key in held else make()
    while len(held) > KEPT:
        del held[next(iter(held))]
    return held[key]


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator]) -> Callable[[Iterator[pa.RecordBatch]], Iterator]:
    """A mapInArrow function that gives free memory back to the system when its task ends: workers stay, also through stages that need none."""

    def tidied(batches):
        import contextlib
        import ctypes
        import gc

        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):  # the C library of some systems lacks it
                ctypes.CDLL("libc.so.6").malloc_trim(0)

    return tidied


class Bounded(dict):
    """A cache that fills itself by ``make`` and forgets everything when it has ``most`` entries."""

    def __init__(self, make: Callable, most: int = 400_000, longest: int = 64):
        super().__init__()
        self.make, self.most, self.longest = make, most, longest

    def __missing__(self, key):
        value = self.make(key)
        if len(key) <= self.longest:
            if len(self) >= self.most:
                self.clear()
            self[key] = value
        return value


def by_batch(df: DataFrame, rows: Callable[[Iterator[pa.RecordBatch]], Iterator[dict]], schema: str) -> DataFrame:
    """mapInArrow over a generator of column dictionaries; empty ones are left out."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    kinds = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches):
        for columns in rows(b for b in batches if b.num_rows):
            yield pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) for f in kinds], schema=kinds)

    return df.mapInArrow(tidy(run), schema)


def id_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """The two columns that text operators need, null texts as empty ones, and a struct of columns to hand on."""
    more = [F.struct(*carry).alias("carry")] if carry else []
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), *more)


def texts(batch: pa.RecordBatch) -> list[str]:
    return batch.column(1).to_pylist()


def raw(batch: pa.RecordBatch) -> list[bytes]:
    """The texts as UTF-8."""
    c = batch.column(1)
    return c.cast(pa.large_binary() if pa.types.is_large_string(c.type) else pa.binary()).to_pylist()


class Splitter:
    r"""findall for patterns of \p{L}, \p{N} and \s, as tokenizers write them.

    Texts of common Latin characters go to ``re`` with the classes spelled out for those
    characters, which is some times faster; others go to ``regex``. White space is the
    Unicode property, without the separators U+001C to U+001F that Python adds.
    """

    #: Latin letters without U+0130 and U+017F, whose case changes differ between engines, and common punctuation.
    PLAIN = (*range(0x130), *range(0x131, 0x17F), *range(0x2010, 0x2028), *range(0x2030, 0x205F), 0x20AC)

    def __init__(self, pattern: str):
        import re
        import unicodedata

        import regex

        of = lambda kind: "".join(re.escape(chr(c)) for c in self.PLAIN if unicodedata.category(chr(c))[0] == kind)
        blank = "".join(re.escape(chr(c)) for c in self.PLAIN if regex.match(r"\p{White_Space}", chr(c)))
        full = pattern.replace(r"\S", r"\P{White_Space}").replace(r"\s", r"\p{White_Space}")
        plain, at = "", 0
        for m in re.finditer(r"\[(\^?)([^\]]*)\]|\\p\{([LN])\}|\\(s|S)", pattern):
            inside = (m[2] or "").replace(r"\s", blank).replace(r"\p{L}", of("L")).replace(r"\p{N}", of("N"))
            one = f"[{m[1]}{inside}]" if m[2] else f"[{of(m[3])}]" if m[3] else f"[{'^' * (m[4] == 'S')}{blank}]"
            plain += pattern[at : m.start()] + one
            at = m.end()
        self._plain = re.compile(plain + pattern[at:])
        self._full = regex.compile(full)
        self._odd = re.compile("[^" + "".join(map(chr, self.PLAIN)).replace("\\", "\\\\").replace("]", "\\]").replace("-", "\\-").replace("^", "\\^") + "]")

    def is_plain(self, text: str) -> bool:
        return text.isascii() or not self._odd.search(text)

    def __call__(self, text: str) -> list[str]:
        return (self._plain if self.is_plain(text) else self._full).findall(text)
