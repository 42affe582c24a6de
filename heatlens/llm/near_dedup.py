"""Near duplicates by a chosen-path set similarity join on minwise signatures.

A document's set is its distinct shingles of words, whole, in lower case. Documents of equal
sets are one node of the join from the start. Independent trees branch documents by the
values of chosen minwise coordinates: a tree's root by one wide value, every node of more than
``BLOCK`` documents by two further coordinates, again and again until its children are small.
Small nodes are compared exhaustively: in a node, signatures tell which documents may have a
partner at all (with a margin of 3.5 standard deviations), and those are compared with each
other on their full sets, of which only links that join components leave the node. Nodes of
``FEW`` documents and less hand their likely pairs on instead, which are confirmed one by one;
no estimate closes a pair in either case. Before a large node branches, its documents are
compared with a few of its own, the pivots, and labelled with the component that their confirmed
links put them in; nodes whose documents all bear one label need no more work, and documents of a
node's most frequent label are not compared among themselves. So a large group of near copies
that hangs together costs a few comparisons for each document.
A large node in which few documents are outside its most frequent label compares these with the whole node, in blocks of bounded size, instead
of branching. So do nodes that stay large after ``DEPTH`` levels: documents whose coordinates
hardly differ, and which yet are no links.

Links make components by alternating star contractions. A pair at the limit meets in no node of any
tree with a chance of (1 - pct / 100) ** ``TREES``, and a little more where nodes branched;
the estimate hides it with a chance of about 2 in 10,000 for each such pair.

Defined results: texts without words (null or empty) have the empty set and are linked with
nothing; texts of fewer words than a shingle have one shingle of all; ties go to the
smaller id; a row with a null id is linked with nothing and kept, with a null component;
a row that the table holds twice is given twice, with one component; of an id with several texts, each row
has the component of its own set, and of sets that have that id as their least one is compared and stands for all; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Bounded, id_text, raw, shared, stored, tidy

TREES, COORDINATES, DEPTH = 8, 64, 6
#: Documents of a node that hands pairs on, and of one that is compared all with all; pivots of a larger node.
FEW, BLOCK, PIVOTS = 12, 4096, 8
#: Shingles of a node that is compared all with all.
HEAVY = 1 << 22
#: Bits of the table that tells which texts a comparison needs.
MARKS = 1 << 23

_MIX = np.random.default_rng(4711).integers(1, 1 << 63, (3, 256), dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def words(text: bytes) -> list[bytes]:
    """Bytes split at the ASCII white space, and lower() changes A-Z only."""
    return text.lower().split()


class Shingler:
    """Sets of hashed shingles."""

    def __init__(self, size: int):
        import xxhash

        self.size, self.word = size, Bounded(xxhash.xxh3_64_intdigest, 200_000)

    def __call__(self, text: bytes) -> np.ndarray:
        h = words(text)
        h = np.fromiter(map(self.word.__getitem__, h), np.uint64, len(h))
        n = len(h) - self.size + 1
        if n > 1:
            s = np.zeros(n, np.uint64)
            for i in range(self.size):
                s += h[i : i + n] * _MIX[0, i]
        elif len(h):
            # One shingle of all words: as above if there are enough, else told apart by their number.
            s = np.atleast_1d((h * np.resize(_MIX[0], len(h))).sum(dtype=np.uint64))
            if len(h) < self.size:
                s = s + _MIX[2, len(h) % 256]
        else:
            return h
        s ^= s >> np.uint64(32)
        s *= _MIX[1, 0]
        s ^= s >> np.uint64(29)
        return np.unique(s)


def signatures(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """16 bits of the minwise hash of each non-empty set for each coordinate, and all bits of each tree's first."""
    flat = np.concatenate(sets)
    starts = np.cumsum([0, *map(len, sets[:-1])])
    out = np.empty((len(sets), COORDINATES), np.uint16)
    wide = np.empty((len(sets), TREES), np.uint64)
    for c in range(COORDINATES):
        low = np.minimum.reduceat(flat * _MIX[1, c + 1] + _MIX[2, c + 1], starts)
        out[:, c] = (low * _MIX[0, 255]) >> np.uint64(48)
        if c % (COORDINATES // TREES) == 0:
            wide[:, c // (COORDINATES // TREES)] = low
    return out, wide


def _signed(size: int):
    def run(batches):
        import xxhash

        shingler = shared(("shingler", size), lambda: Shingler(size))
        for batch in batches:
            ids, sets = batch.column(0).to_pylist(), []
            sigs: list[bytes | None] = []
            roots: list[list[int] | None] = []
            n, one, two = [], [], []

            def sign():
                full = [s for s in sets if len(s)]
                made, wide = map(iter, signatures(full) if full else ((), ()))
                sigs.extend(next(made).tobytes() if len(s) else None for s in sets)
                roots.extend(next(wide).view(np.int64).tolist() if len(s) else None for s in sets)
                sets.clear()

            held = 0
            for text in raw(batch):
                s = shingler(text)
                d = xxhash.xxh3_128_digest(s.tobytes())
                one.append(int.from_bytes(d[:8], "little", signed=True))
                two.append(int.from_bytes(d[8:], "little", signed=True))
                n.append(len(s))
                sets.append(s)
                held += len(s)
                if held > 1 << 16:
                    sign()
                    held = 0
            sign()
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(n, pa.int64()), pa.array(one, pa.int64()), pa.array(two, pa.int64()), pa.array(sigs, pa.binary()), pa.array(roots, pa.list_(pa.int64())), batch.column(2)], ["doc_id", "n", "f1", "f2", "sig", "roots", "text_hash"])

    return run


def _groups(batches):
    """Rows of equal first column, as lists; rows come sorted by it and may be split over batches."""
    held: list[tuple] = []
    for batch in batches:
        rows = [*held, *zip(*(c.to_pylist() for c in batch.columns), strict=True)]
        groups, now = [], None
        for row in rows:
            if not groups or row[0] != now:
                now = row[0]
                groups.append([])
            groups[-1].append(row)
        held = groups.pop() if groups else []
        yield groups
    if held:
        yield [held]


def _leaves(cut: float):
    """What a node of at most ``BLOCK`` documents leaves to compare; its rows are node, rep, sig, label.

    A node of few documents gives its likely pairs (rep, other). From a larger one come its documents
    that have a likely partner, in one block for all that likely pairs connect, whatever node it comes from.
    """
    import xxhash

    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int8())

    def look(group: list[tuple]) -> list[tuple]:
        group = sorted({r[1]: r for r in group}.values(), key=lambda r: r[1])
        m = np.frombuffer(b"".join(r[2] for r in group), np.uint16).reshape(len(group), COORDINATES)
        likely = np.empty((len(group),) * 2, bool)
        for at in range(0, len(group), 256):
            like = np.zeros((len(m[at : at + 256]), len(group)), np.uint8)
            for c in range(COORDINATES):
                like += m[at : at + 256, c, None] == m[None, :, c]
            likely[at : at + 256] = like >= cut * COORDINATES
        np.fill_diagonal(likely, False)
        known = {x: i for i, x in enumerate({r[3] for r in group if r[3] is not None})}
        label = np.array([known.get(r[3], -1 - i) for i, r in enumerate(group)])
        if known:
            likely &= label[:, None] != label[None, :]
        if len(group) <= FEW:
            return [(None, group[i][1], group[j][1], None, 0) for i, j in zip(*np.nonzero(np.triu(likely, 1)), strict=True)]
        out, open_ = [], likely.any(1)
        while open_.any():
            part = np.zeros(len(group), bool)
            new = np.zeros(len(group), bool)
            new[np.argmax(open_)] = True
            while new.any():
                part |= new
                new = likely[new].any(0) & ~part
            open_ &= ~part
            at = np.nonzero(part)[0]
            block = xxhash.xxh3_64_intdigest(np.array([group[i][1] for i in at]).tobytes()) - (1 << 63)
            labels, times = np.unique(label[at], return_counts=True)
            major = labels[np.argmax(times * (labels >= 0))]
            out += [(block, group[i][1], None, group[i][3], 2 if label[i] == major >= 0 else 3) for i in at]
        return out

    def run(batches):
        for groups in _groups(batches):
            found = [p for g in groups if len(g) > 1 for p in look(g)]
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in found], kind) for k, kind in enumerate(kinds)], ["block", "rep", "other", "label", "role"])

    return run


def _spanning(size: int, pct: int):
    """Links on full sets that join components within a block; its rows are block, rep, label, role, text.

    Documents whose role has the first bit are compared with those whose role has the second.
    """

    def links(shingler, group: list[tuple]) -> list[tuple[int, int]]:
        sets = {}
        for r in group:
            if r[1] not in sets and not len(sets.setdefault(r[1], shingler(r[4]))):
                del sets[r[1]]
        asks, answers = ({r[1]: r[2] for r in group if r[3] & bit and r[1] in sets} for bit in (1, 2))
        if not asks or not answers:
            return []
        top: dict = {}

        def root(x):
            while top.setdefault(x, x) != x:
                top[x] = top[top[x]]
                x = top[x]
            return x

        for rep, label in (asks | answers).items():
            if label is not None:
                top[root(rep)] = root(("label", label))
        apart = len({root(rep) for rep in sets})
        others = list(answers)
        n = np.array([len(sets[x]) for x in others])
        known, codes = np.unique(np.concatenate([sets[x] for x in others]), return_inverse=True)
        starts, mark, out = np.cumsum(n) - n, np.zeros(len(known), bool), []
        for rep in asks:
            if apart == 1:
                break
            s = sets[rep]
            at = np.minimum(np.searchsorted(known, s), len(known) - 1)
            at = at[known[at] == s]
            mark[at] = True
            both = np.add.reduceat(mark[codes], starts, dtype=np.int64)
            mark[at] = False
            for k in np.nonzero(100 * both >= pct * (len(s) + n - both))[0]:
                x, y = root(rep), root(others[k])
                if x != y:
                    top[x] = y
                    apart -= 1
                    out.append((rep, others[k]))
        return out

    def run(batches):
        shingler = shared(("shingler", size), lambda: Shingler(size))
        for groups in _groups(batches):
            found = [p for g in groups for p in links(shingler, g)]
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in found], pa.int64()) for k in (0, 1)], ["a", "b"])

    return run


def _among(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """The rows of docs whose doc_id is among ids (a column, rep), and some more: told by a table of ``MARKS`` bits that is sent to all."""
    h = lambda c: F.xxhash64(c).bitwiseAND(F.lit(MARKS - 1))
    ids = ids.select(h("rep").alias("h")).select(F.expr("h DIV 64").alias("at"), F.expr("shiftleft(1L, CAST(h % 64 AS int))").alias("bit"))
    marks = ids.groupBy("at").agg(F.bit_or("bit").alias("bits"))
    hit = F.expr("(bits & shiftleft(1L, CAST(h % 64 AS int))) <> 0")
    return docs.withColumn("h", h("doc_id")).withColumn("at", F.expr("h DIV 64")).join(F.broadcast(marks), "at").where(hit).select(*docs.columns)


def _met(cut: float):
    """The pivots that each document may be a link of and is not known to be connected with; rows are rep, sig, label, pivots."""

    def run(batches):
        for batch in batches:
            a, b, cache = [], [], {}
            for rep, sig, label, pivots in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                key = tuple(p["rep"] for p in pivots)
                if key not in cache:
                    cache[key] = np.frombuffer(b"".join(p["sig"] for p in pivots), np.uint16).reshape(-1, COORDINATES)
                for i in np.nonzero((cache[key] == np.frombuffer(sig, np.uint16)).sum(1) >= cut * COORDINATES)[0]:
                    if key[i] != rep and (label is None or label != pivots[i]["label"]):
                        a.append(min(rep, key[i]))
                        b.append(max(rep, key[i]))
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    return run


def linked(reps: DataFrame, texts: DataFrame, size: int, pct: int) -> DataFrame:
    """Confirmed links a, b that connect all documents that links connect; reps: rep, n, sig, roots."""
    limit = pct / 100
    cut = limit - 3.5 * (limit * (1 - limit) / COORDINATES) ** 0.5
    kind = "a long, b long"
    leaf = "block long, rep long, other long, label long, role byte"

    def confirm(pairs: DataFrame) -> DataFrame:
        # One text for each representative, also where its id repeats with other texts.
        ids = pairs.select(F.explode(F.array("a", "b")).alias("rep"))
        return stored(confirmed(pairs, _among(texts, ids), size, pct).distinct())

    root = F.posexplode("roots").alias("tree", "value")
    nodes = reps.select("rep", "n", "sig", root).select(F.xxhash64("tree", "value").alias("node"), "rep", "n", "sig", F.lit(None).cast("long").alias("label"))
    small, links = [], []
    for depth in range(DEPTH + 1):
        sizes = nodes.groupBy("node").agg(F.count("*").alias("size"), F.sum("n").alias("weight"), F.count("label").alias("labelled"), F.min("label").alias("l1"), F.max("label").alias("l2"))
        fits = F.expr(f"size <= {BLOCK} AND (weight <= {HEAVY} OR size <= {FEW})")
        sizes = sizes.where("size > 1 AND NOT (labelled = size AND l1 = l2)").select("node", "size", "weight", fits.alias("fits"))
        nodes = stored(nodes.join(sizes, "node"))
        rows = nodes.where("fits").select("node", "rep", "sig", "label").repartition(F.col("node")).sortWithinPartitions("node")
        small.append(stored(rows.mapInArrow(tidy(_leaves(cut)), leaf)))
        large = nodes.where("NOT fits")
        if large.isEmpty():
            break
        links.append(confirm(_pivoted(large, reps, cut)))
        # Labels are components of what is confirmed so far.
        label = components(_all(links)).select(F.col("node").alias("rep"), F.col("component").alias("label"))
        label = label.unionByName(label.select(F.col("label").alias("rep"), "label").distinct())
        large = large.drop("label").join(label, "rep", "left")
        of = large.groupBy("node").agg(F.count("label").alias("labelled"), F.min("label").alias("l1"), F.max("label").alias("l2"), F.mode("label", True).alias("major"))
        large = large.join(of, "node").where("NOT (labelled = size AND l1 = l2)").withColumn("minor", F.expr("label IS NULL OR label <> major"))
        of = large.groupBy("node").agg(F.count_if("minor").alias("n_minor"))
        large = stored(large.join(of, "node"))
        last = F.lit(depth == DEPTH) | (F.col("n_minor") <= BLOCK // 2)
        small.append(stored(_blocked(large.where(last))))
        branch = large.where(~last).withColumn("branch", F.explode(F.array(F.lit(0), F.lit(1))))
        value = F.col("sig").substr(F.pmod(F.xxhash64("node", "branch"), F.lit(COORDINATES)).cast("int") * 2 + 1, F.lit(2))
        nodes = branch.select(F.xxhash64("node", "branch", value).alias("node"), "rep", "n", "sig", "label")
    found = stored(_all(small))
    # The trees of a group often end in the same block.
    blocks = found.where("block IS NOT NULL").select("block", "rep", "label", "role").dropDuplicates(["block", "rep", "role"])
    data = _among(texts, blocks.select("rep")).select(F.col("doc_id").alias("rep"), F.col("text").cast("binary").alias("text"))
    rows = data.join(blocks.hint("shuffle_hash"), "rep").select("block", "rep", "label", "role", "text").repartition(F.col("block")).sortWithinPartitions("block")
    links.append(stored(rows.mapInArrow(tidy(_spanning(size, pct)), kind).distinct()))
    links.append(confirm(stored(found.where("other IS NOT NULL").select(F.col("rep").alias("a"), F.col("other").alias("b")).distinct())))
    return _all(links)


def _all(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _pivoted(large: DataFrame, reps: DataFrame, cut: float) -> DataFrame:
    """Likely pairs of each document of large nodes with its node's pivots, unlabelled documents first."""
    order = lambda i: F.xxhash64("rep", F.lit(i)).bitwiseAND(F.lit((1 << 61) - 1)) + F.when(F.col("label").isNull(), 0).otherwise(1 << 61)
    picked = large.groupBy("node").agg(F.first("size").alias("size"), F.array_distinct(F.array(*[F.min_by(F.struct("rep", "sig", "label"), order(i)) for i in range(PIVOTS)])).alias("pivots"))
    # A node's rows go to as many tasks as it has blocks' worth of documents, and its pivots to each of them.
    parts = F.ceil(F.col("size") / BLOCK).cast("long")
    pivots = picked.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1))).select("node", "part", "pivots")
    met = large.select("node", F.pmod(F.xxhash64("rep"), parts).alias("part"), "rep", "sig", "label").join(pivots, ["node", "part"]).select("rep", "sig", "label", "pivots")
    return stored(met.mapInArrow(tidy(_met(cut)), "a long, b long").distinct())


def _blocked(rows: DataFrame) -> DataFrame:
    """Blocks of bounded size that bring each document outside its node's most frequent label together with the whole node."""
    # Half a block of either side.
    count = lambda c: F.greatest(F.lit(1), F.ceil(2 * F.col(c) / BLOCK), F.ceil(2 * F.col("weight") * F.col(c) / F.col("size") / HEAVY)).cast("int")
    rows = rows.withColumns({"wide": count("size"), "high": count("n_minor")})
    own = lambda c: F.pmod(F.xxhash64("rep"), c).cast("int")
    asks = rows.where("minor").withColumns({"row": own("high"), "column": F.explode(F.sequence(F.lit(0), F.col("wide") - 1)), "role": F.lit(1)})
    answers = rows.withColumns({"column": own("wide"), "row": F.explode(F.sequence(F.lit(0), F.col("high") - 1)), "role": F.lit(2)})
    return asks.unionByName(answers).select(F.xxhash64("node", "row", "column").alias("block"), "rep", F.lit(None).cast("long").alias("other"), "label", F.col("role").cast("byte").alias("role"))


def confirmed(pairs: DataFrame, docs: DataFrame, size: int, pct: int) -> DataFrame:
    """The pairs whose full sets are alike, with both sizes; docs: doc_id, text."""

    def run(batches):
        shingler, last = shared(("shingler", size), lambda: Shingler(size)), (None, None)
        for batch in batches:
            keep = []
            a, b, text_a, text_b = (c.to_pylist() for c in batch.columns)
            for k in range(len(a)):
                if last[0] != a[k]:
                    last = a[k], shingler(text_a[k])
                x, y = last[1], shingler(text_b[k])
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(100 * both >= pct * (len(x) + len(y) - both))
            mask = np.array(keep, bool)
            yield pa.RecordBatch.from_arrays([batch.column(i).filter(pa.array(mask)) for i in (0, 1)], ["a", "b"])

    data = docs.select("doc_id", F.col("text").cast("binary").alias("data"))
    rows = data.withColumnsRenamed({"doc_id": "b", "data": "data_b"}).join(pairs.hint("shuffle_hash"), "b")
    rows = rows.join(data.withColumnsRenamed({"doc_id": "a", "data": "data_a"}), "a").select("a", "b", "data_a", "data_b")
    return rows.mapInArrow(tidy(run), "a long, b long")


def _stars(batches):
    """The edges that a task holds, as stars around the least node of each of their components."""
    top: dict[int, int] = {}

    def root(x: int) -> int:
        while top.setdefault(x, x) != x:
            top[x] = top[top[x]]
            x = top[x]
        return x

    def stars():
        rows = [(x, y) for x in list(top) for y in [root(x)] if x != y]
        top.clear()
        return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64()) for k in (0, 1)], ["u", "v"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            x, y = sorted((root(a), root(b)))
            top[y] = x
        if len(top) > 200_000:
            yield stars()
    yield stars()


def components(links: DataFrame) -> DataFrame:
    """node, component: the least node that links reach, by alternating large and small stars, after each task has joined what it holds itself."""
    edges = stored(links.mapInArrow(tidy(_stars), "u long, v long").distinct())
    mark = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        edges = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = edges.groupBy("u").agg(F.min("v").alias("m"))
        small = edges.join(least, "u")
        edges = stored(small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v"))).where("u <> v").distinct())
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
        mark = now


def cluster(docs: DataFrame, size: int = 3, pct: int = 85) -> DataFrame:
    """doc_id, n_shingles, component_id, kept, set_id, text_hash (xxhash64 of the text) of each document."""
    texts = id_text(docs)
    signed = stored(texts.withColumn("text_hash", F.xxhash64("text")).mapInArrow(tidy(_signed(size)), "doc_id long, n long, f1 long, f2 long, sig binary, roots array<long>, text_hash long"))
    sets = stored(signed.where("n > 0 AND doc_id IS NOT NULL").groupBy("f1", "f2").agg(F.min("doc_id").alias("rep")))
    firsts = signed.where("n > 0").select(F.col("doc_id").alias("rep"), "n", "f1", "f2", "sig", "roots")
    one = F.min(F.struct("f1", "f2", "n", "sig", "roots")).alias("_")
    reps = stored(firsts.join(sets, ["f1", "f2", "rep"], "left_semi").groupBy("rep").agg(one).select("rep", "_.n", "_.sig", "_.roots"))
    reached = components(linked(reps, texts, size, pct))
    owner = sets.join(reached.withColumnRenamed("node", "rep"), "rep", "left").select("f1", "f2", "rep", F.coalesce("component", "rep").alias("component"))
    out = signed.select("doc_id", "n", "f1", "f2", "text_hash").join(owner, ["f1", "f2"], "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"), F.when(F.col("doc_id").isNotNull(), F.coalesce("rep", "doc_id")).alias("set_id"), "text_hash")


#: For DuckDB: links from counts of shared shingles, components by walking them.
ORACLE_SQL = """
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w WHERE len(ws) >= 3)
      UNION ALL SELECT doc_id, array_to_string(ws, ' ') AS g FROM w WHERE len(ws) IN (1, 2)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS common FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * common >= 85 * (x.n + y.n - common)),
u AS (SELECT a AS x, b AS y FROM e UNION ALL SELECT b, a FROM e),
r AS (SELECT doc_id AS x, doc_id AS y FROM w UNION SELECT r.x, u.y FROM r JOIN u ON r.y = u.x),
c AS (SELECT x AS doc_id, min(y) AS component_id FROM r GROUP BY x)
SELECT doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, component_id, doc_id = component_id AS kept FROM c LEFT JOIN n USING (doc_id)
"""
