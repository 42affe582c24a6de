"""Repeated byte strings of a corpus by enhanced suffix arrays, without one array of the corpus.

Every string of ``LEAST`` bytes holds a k-gram that is the least by hash among its k-grams
(the first one, if equal), and equal strings hold it at the same place. These seeds, about
1.2 for each hundred bytes, are counted; what repeats can only lie around seeds that occur
more than once. A seed's surroundings are all bytes of the ``LEAST``-byte strings over it;
equal ones are one kind, counted before it is shuffled, so a passage that a third of all documents
holds is a few rows a task.

The kinds of a seed are sorted by the bytes from the seed on, which gives an array of suffixes and one of
the common prefixes of neighbours. A stack scan of the latter builds the tree of prefix intervals. In every
interval the bytes before the seed, read backwards, have their own order and common prefixes, and
the intervals of those are the groups that agree to both sides; where the members of a group differ both before and behind it, it is
a maximal repeat, given with all its members. A group is a repeat if what it shares before and behind adds
up to ``LEAST``.

A seed with more kinds than ``CROWD`` is split: strings that begin early before the seed share the bytes
just before it, strings that begin late share the bytes after it, so the seed's kinds are dealt
by the hash of either part, each part again with half of the beginnings, until few are left in a part
or the part is the whole string. Parts of one kind that occurs once are dropped on the way.

Strings never cross documents; what is removed is judged on
the input, so all occurrences go, the first one included. Documents are told apart by 128 bits.

Defined results: a null text is empty; texts shorter than ``LEAST`` bytes keep everything;
of a text that occurs twice nothing is kept; a row that the table holds twice is a repeat
like any other; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_batch, id_text, shared, stored, tidy

LEAST, GRAM = 200, 32
REACH = LEAST - GRAM
#: Kinds of surroundings that one suffix array holds.
CROWD = 32_768
#: Bytes of a text that are hashed at once.
CHUNK = 1 << 20


class Roller:
    """Hashes of all k-grams of a chunk."""

    def __init__(self, gram: int = GRAM, longest: int = CHUNK + LEAST):
        r = np.random.default_rng(20240)
        self.gram = gram
        self.byte = r.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        base = 0x9E3779B97F4A7C15
        back = pow(base, -1, 1 << 64)
        self.up, self.down = (np.cumprod(np.array([1, *[b] * (longest - 1)], np.uint64)) for b in (base, back))

    def __call__(self, data: np.ndarray) -> np.ndarray:
        s = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(self.byte[data] * self.up[: len(data)], out=s[1:])
        x = s[self.gram :] - s[: -self.gram]
        x *= self.down[: len(x)]
        x ^= x >> np.uint64(31)
        x *= np.uint64(0xD6E8FEB86659FD93)
        x ^= x >> np.uint64(32)
        return x


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least of each run of that many values."""
    n = len(x)
    padded = np.full(-(-n // width) * width, np.iinfo(np.uint64).max)
    padded[:n] = x
    blocks = padded.reshape(-1, width)
    forward = np.minimum.accumulate(blocks, 1).ravel()
    backward = np.minimum.accumulate(blocks[:, ::-1], 1)[:, ::-1].ravel()
    return np.minimum(backward[: n - width + 1], forward[width - 1 : n])


def seeds(data: bytes, roller: Roller) -> tuple[np.ndarray, np.ndarray]:
    """Places and hashes of a text's seeds."""
    places, hashes, last = [], [], -1
    for at in range(0, len(data) - LEAST + 1, CHUNK):
        x = roller(np.frombuffer(data, np.uint8, min(CHUNK + LEAST - 1, len(data) - at), at))
        low = np.uint64((1 << 21) - 1)
        least = _sliding_least(x & ~low | np.arange(len(x), dtype=np.uint64), LEAST - GRAM + 1)
        found = (least[np.concatenate([[True], least[1:] != least[:-1]])] & low).astype(np.int64)
        found = found[found + at > last]
        if len(found):
            last = at + int(found[-1])
            places.append(found + at)
            hashes.append(x[found])
    none = np.zeros(0, np.int64)
    return (np.concatenate(places), np.concatenate(hashes).view(np.int64)) if places else (none, none)


def _joined(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans that overlap or touch become one."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def _shared(a: bytes, b: bytes) -> int:
    """Length of the common prefix."""
    low, high = 0, min(len(a), len(b))
    if a[:high] == b[:high]:
        return high
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if a[:mid] == b[:mid] else (low, mid - 1)
    return low


def _sorted(texts: list[bytes]) -> tuple[list[int], list[int]]:
    """Texts' order, and the lengths of the common prefixes of neighbours in it."""
    order = sorted(range(len(texts)), key=texts.__getitem__)
    return order, [_shared(texts[a], texts[b]) for a, b in pairwise(order)]


class _Least:
    """The least of any run of values."""

    def __init__(self, values: list[int]):
        self.rows = [values]
        while 2 << (len(self.rows) - 1) <= len(values):
            last, step = self.rows[-1], 1 << (len(self.rows) - 1)
            self.rows.append([min(a, b) for a, b in zip(last, last[step:])])

    def __call__(self, start: int, end: int) -> int:
        k = (end - start).bit_length() - 1
        row = self.rows[k]
        return min(row[start], row[end - (1 << k)])


def _intervals(shared_: list[int], least: int):
    """A stack scan over common prefixes of neighbours: (length, first, last + 1) of every interval of at least that length."""
    opened: list[tuple[int, int]] = []
    for at, now in enumerate([*shared_, -1]):
        start = at
        while opened and opened[-1][0] > now:
            length, start = opened.pop()
            yield length, start, at + 1
        if now >= least and (not opened or opened[-1][0] < now):
            opened.append((now, start))


def repeat_groups(around: list[tuple[bytes, int]]):
    """Groups of surroundings (bytes, the seed's place in them) that share enough: bytes shared before the seed, bytes from the seed on, members, whether the group is maximal to both sides."""
    order, ahead = _sorted([data[seed:] for data, seed in around])
    back_order, back = _sorted([data[:seed][::-1] for data, seed in around])
    rank, place = [0] * len(around), [0] * len(around)
    for k, i in enumerate(back_order):
        rank[i] = k
    for k, i in enumerate(order):
        place[i] = k
    back_least, ahead_least = _Least(back), _Least(ahead)
    for right, first, last in _intervals(ahead, max(1, LEAST - REACH)):
        ranks = sorted(rank[i] for i in order[first:last])
        between = [back_least(a, b) for a, b in pairwise(ranks)]
        for left, a, b in _intervals(between, max(0, LEAST - right)):
            members = [back_order[k] for k in ranks[a:b]]
            places = [place[i] for i in members]
            yield left, right, members, ahead_least(min(places), max(places)) == right


def _covered(rows: list[tuple]) -> list[tuple]:
    """Surroundings (document, start, bytes, seed's place in them) of one seed to repeated spans (document, start, end)."""
    low, high = [1 << 40] * len(rows), [-1] * len(rows)
    for left, right, members, _ in repeat_groups([(r[2], r[3]) for r in rows]):
        for i in members:
            # All strings over one seed overlap, so a member's repeats are one span.
            low[i], high[i] = min(low[i], rows[i][3] - left), max(high[i], rows[i][3] + right)
    return [(r[0], r[1] + a, r[1] + b) for r, a, b in zip(rows, low, high, strict=True) if b >= 0]


def _seed_rows(batches):
    import xxhash

    roller = shared("roller", Roller)
    for batch in batches:
        own, places, hashes, around = [], [], [], []
        for i, text in enumerate(batch.column(1).to_pylist()):
            at, h = seeds(text, roller)
            own.append(np.full(len(at), i, np.int64))
            places.append(at)
            hashes.append(h)
            around += [xxhash.xxh3_64_intdigest(text[max(0, p - REACH) : p + LEAST], min(p, REACH)) for p in at.tolist()]
        if own:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(hashes)), pa.array(np.array(around, np.uint64).view(np.int64)), batch.column(0).take(pa.array(np.concatenate(own))), pa.array(np.concatenate(places))], ["h", "around", "key", "at"])


def _fetched(batches):
    """The surroundings of the places asked for in each document."""
    for batch in batches:
        out: dict[str, list] = {k: [] for k in ("h", "around", "kinds", "key", "start", "data", "seed")}
        for key, data, wanted in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            for w in wanted:
                start = max(0, w["at"] - REACH)
                part = data[start : w["at"] + LEAST]
                if len(part) >= LEAST:
                    for k, v in zip(out, (w["h"], w["around"], w["kinds"], key, start, part, w["at"] - start), strict=True):
                        out[k].append(v)
        yield pa.RecordBatch.from_arrays([pa.array(v, pa.binary() if k in ("data", "key") else pa.int64()) for k, v in out.items()], list(out))


def _by_part(batches):
    """Lists of rows of equal first column, which come sorted by it and may be split over batches."""
    held: list[tuple] = []
    for batch in batches:
        groups, now = [], None
        for row in [*held, *zip(*(c.to_pylist() for c in batch.columns), strict=True)]:
            if row[0] != now:
                now = row[0]
                groups.append([])
            groups[-1].append(row[1:])
        held = [(now, *r) for r in groups.pop()] if groups else []
        yield groups
    if held:
        yield [[r[1:] for r in held]]


def _searched(batches):
    """Repeated spans among the surroundings of each part: part, key, start, data, seed."""
    for groups in _by_part(batches):
        found = [s for g in groups if len(g) > 1 for s in _covered(g)]
        yield pa.RecordBatch.from_arrays([pa.array([s[i] for s in found], pa.int64() if i else pa.binary()) for i in range(3)], ["key", "start", "end"])


def _grouped(batches):
    """Maximal repeats among the surroundings of each part (part, h, around, data, seed), a row for each member: grp, length, h, around, before."""
    for groups in _by_part(batches):
        out: list[tuple] = []
        for g in groups:
            for left, right, members, maximal in repeat_groups([(r[2], r[3]) for r in g]) if len(g) > 1 else ():
                if maximal:
                    named = hashlib.md5(b"|".join(b"%d %d" % g[i][:2] for i in sorted(members, key=lambda i: g[i][:2])) + b" %d %d" % (left, right)).digest()
                    out += [(named, left + right, *g[i][:2], left) for i in members]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], pa.int64() if i else pa.binary()) for i in range(5)], ["grp", "length", "h", "around", "before"])


_PART = "part binary, lo int, hi int, h long, around long, key binary, start long, data binary, seed long"


def _halved(batches):
    """Each row for either half of the beginnings lo .. hi before its seed, by the hash of the bytes that all strings of that half share."""
    import xxhash

    for batch in batches:
        out: list[tuple] = []
        for part, lo, hi, *row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            data, seed = row[-2:]
            for a, b in ((lo, (lo + hi) // 2), ((lo + hi) // 2 + 1, hi)):
                # The text's ends may leave no string of this half.
                if max(a, LEAST - (len(data) - seed)) <= min(b, seed):
                    out.append((xxhash.xxh3_128_digest(part + data[seed - a : seed + LEAST - b]), a, b, *row))
        kinds = (pa.binary(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.binary(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], kind) for i, kind in enumerate(kinds)], [c.split()[0] for c in _PART.split(", ")])


def _parts(around: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """Surroundings in parts of at most ``CROWD``; and rows whose part is one whole string, begun lo bytes before the seed."""
    row = ["h", "around", "key", "start", "data", "seed"]
    part = F.encode(F.col("h").cast("string"), "UTF-8").alias("part")
    small = around.where(F.col("kinds") <= CROWD).select(part, *row)
    large = around.where(F.col("kinds") > CROWD)
    whole = None
    if large.isEmpty():
        return small, whole
    large = large.select(part, F.lit(0).alias("lo"), F.lit(REACH).alias("hi"), *row)
    while True:
        large = stored(large.where("lo < hi").mapInArrow(tidy(_halved), _PART))
        sizes = stored(large.groupBy("part").agg(F.count("*").alias("n")).where("n > 1"))
        large = large.join(sizes, "part")
        small = small.unionByName(large.where(F.col("n") <= CROWD).select("part", *row))
        large = large.where(F.col("n") > CROWD).drop("n")
        done = large.where("lo = hi")
        whole = done if whole is None else whole.unionByName(done)
        large = stored(large)
        if large.where("lo < hi").isEmpty():
            return small, whole


def _seeded(docs: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Rows of seeds that occur more than once; their kinds with counts and one place; the surroundings to compare."""
    rows = docs.where(F.length("data") >= LEAST).select("key", "data").mapInArrow(tidy(_seed_rows), "h long, around long, key binary, at long")
    # Stored, so that both sides of the join are plain and a hot seed's side can be split.
    often = stored(rows.groupBy("h").agg(F.count("*").alias("seen")).where("seen > 1").select("h"))
    rows = stored(rows.join(often, "h"))
    # One row for each kind of surroundings, with one of its places.
    place = F.xxhash64("key", "at")
    kinds = stored(rows.groupBy("h", "around").agg(F.count("*").alias("n"), F.min_by(F.struct("key", "at"), place).alias("_")).select("h", "around", "n", "_.*"))
    # Seeds of which some kind is not a repeat as a whole.
    differ = kinds.groupBy("h").agg(F.count("*").alias("kinds"), F.min("n").alias("fewest")).where("kinds > 1 AND fewest = 1").select("h", "kinds")
    asked = kinds.join(differ, "h").groupBy("key").agg(F.collect_list(F.struct("h", "around", "at", "kinds")).alias("asked"))
    around = docs.select("key", "data").join(asked.hint("shuffle_hash"), "key").mapInArrow(tidy(_fetched), "h long, around long, kinds long, key binary, start long, data binary, seed long")
    return rows, kinds, stored(around)


def repeated_spans(docs: DataFrame) -> DataFrame:
    """key, spans (array of start, end): what repeats in each document; docs: key, data (binary)."""
    rows, kinds, around = _seeded(docs)
    twice = stored(kinds.where("n > 1").select("h", "around"))
    spans = rows.join(twice, ["h", "around"]).select("key", (F.col("at") - REACH).alias("start"), (F.col("at") + LEAST).alias("end"))
    small, whole = _parts(around)
    compared = small.select("part", "key", "start", "data", "seed").repartition(F.col("part")).sortWithinPartitions("part").mapInArrow(tidy(_searched), "key binary, start long, end long")
    spans = spans.unionByName(compared)
    if whole is not None:
        begin = F.col("start") + F.col("seed") - F.col("lo")
        spans = spans.unionByName(whole.select("key", begin.alias("start"), (begin + LEAST).alias("end")))
    return spans.groupBy("key").agg(F.collect_list(F.struct("start", "end")).alias("spans"))


def groups(docs: DataFrame) -> DataFrame:
    """grp, length, key, start: the maximal repeats around every seed with all their occurrences, a row each; docs: key, data (binary).

    A repeat is shown as far as the surroundings of the seed reach; one that holds several seeds has a group for each.
    """
    rows, kinds, around = _seeded(docs)
    small, whole = _parts(around)
    found = small.select("part", "h", "around", "data", "seed").repartition(F.col("part")).sortWithinPartitions("part").mapInArrow(tidy(_grouped), "grp binary, length long, h long, around long, before long").distinct()
    if whole is not None:
        found = found.unionByName(whole.select(F.col("part").alias("grp"), F.lit(LEAST).cast("long").alias("length"), "h", "around", F.col("lo").cast("long").alias("before"))).distinct()
    found = found.join(rows, ["h", "around"]).select("grp", "length", "key", (F.col("at") - F.col("before")).alias("start"))
    # A kind that occurs more than once is a group as far as its surroundings reach.
    again = rows.join(kinds.where("n > 1").select("h", "around"), ["h", "around"]).join(docs.select("key", F.length("data").cast("long").alias("size")).distinct(), "key")
    begin, end = F.greatest(F.col("at") - REACH, F.lit(0)), F.least(F.col("at") + LEAST, F.col("size"))
    named = F.unhex(F.md5(F.concat_ws(" ", "h", "around"))).alias("grp")
    return found.unionByName(again.select(named, (end - begin).alias("length"), "key", begin.alias("start")))


def keyed(docs: DataFrame, carry: tuple[str, ...] = ()) -> DataFrame:
    """key, doc_id, data: the key tells documents apart even where ids repeat; equal rows share it."""
    data = F.col("text").cast("binary")
    key = F.unhex(F.md5(F.concat(F.encode(F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), "UTF-8"), F.lit(b" "), data)))
    return id_text(docs, carry=carry).select(key.alias("key"), "doc_id", data.alias("data"), *(["carry"] if carry else []))


def _cut(data: bytes, spans: list[dict] | None) -> tuple[list[tuple[int, int]], bytes]:
    """Removed runs of a text, and what is left."""
    n = len(data)
    gone = _joined([(max(0, s["start"]), min(n, s["end"])) for s in spans or () if min(n, s["end"]) - max(0, s["start"]) >= LEAST])
    kept, at = [], 0
    for a, b in gone:
        kept.append(data[at:a])
        at = b
    return gone, b"".join([*kept, data[at:]])


def remove(docs: DataFrame, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept (binary) of each document.

    ``carry``: columns that are handed on, in a struct of that name.
    """
    rows = keyed(docs, carry)
    found = stored(repeated_spans(rows))
    more, kind = (["carry"], f", carry {rows.schema['carry'].dataType.simpleString()}") if carry else ([], "")

    def run(batches):
        for batch in batches:
            datas = batch.column(1).to_pylist()
            cut = [_cut(d, s) for d, s in zip(datas, batch.column(2).to_pylist(), strict=True)]
            yield {
                "doc_id": batch.column(0), "n_bytes": [len(d) for d in datas], "n_removed": [sum(b - a for a, b in g) for g, _ in cut], "n_spans": [len(g) for g, _ in cut],
                "kept_sha256": [hashlib.sha256(k).hexdigest() for _, k in cut], "kept": [k for _, k in cut], **{k: batch.column(3) for k in more},
            }

    joined = rows.join(found.hint("shuffle_hash"), "key", "left").select("doc_id", "data", "spans", *more)
    return by_batch(joined, run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary" + kind)
