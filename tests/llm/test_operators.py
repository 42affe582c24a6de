"""Each operator against a brute-force version, a library or an exact round trip."""

import collections
import hashlib
import itertools
import random
import re
import zlib

import numpy as np
from heatlens import _tokenizer_assets as public
import pytest

from heatlens.llm import byte_bpe, html_text, lm, near_dedup, packing, quality, secrets, suffix_dedup, token_counts, topk
from heatlens.llm.common import Splitter

SF = "/root/testdata/sf0.001"
RANKS, WORDS, PIECES = (public.path(n) for n in ("byte_bpe_50k.tiktoken", "word_bpe_49k.json", "piece_bpe_32k.model"))
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def rows(df):
    return [r.asDict() for r in df.collect()]


def hard_texts():
    r = random.Random(5)
    kinds = [(32, 127), (0, 0x300), (0x300, 0x3000), (0x4E00, 0x9FFF), (0x1F300, 0x1F700), (0, 64), (9, 33), (0xC0, 0x17F)]
    made = ["".join(chr(r.randrange(*r.choice(kinds))) for _ in range(50)) for _ in range(400)]
    return [*made, "", "a" * 9000, " " * 3000, "\x1c\x1d a", "ΑΣ ΣΑ İI ſ", "é é", "日本語" * 99, "it's don't <|endoftext|> ▁▁x <0x0A>", "\x85   a"]


# 1: near duplicates


def shingles(text, size=3):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return frozenset(tuple(w[i : i + size]) for i in range(max(1, len(w) - size + 1))) if w else frozenset()


def components(texts, size=3, pct=85):
    sets = {i: shingles(t, size) for i, t in texts}
    top = {i: i for i in sets}

    def root(x):
        while top[x] != x:
            x = top[x]
        return x

    for a, b in itertools.combinations(sets, 2):
        if sets[a] and 100 * len(sets[a] & sets[b]) >= pct * len(sets[a] | sets[b]):
            x, y = sorted((root(a), root(b)))
            top[y] = x
    return {i: (len(sets[i]), root(i)) for i in sets}


def test_near_dedup_groups(spark):
    r = random.Random(1)
    vocabulary = [f"w{i}" for i in range(400)]
    base = [[r.choice(vocabulary) for _ in range(120)] for _ in range(40)]
    texts = [(i, " ".join(b)) for i, b in enumerate(base)]
    for i in range(40, 140):  # near copies, with up to a few words changed; some groups are larger than a node compares at once
        w = list(base[r.randrange(2) if i > 70 else r.randrange(40)])
        for _ in range(r.randrange(5)):
            w[r.randrange(len(w))] = r.choice(vocabulary)
        texts.append((i, " ".join(w)))
    got = {d["doc_id"]: (d["n_shingles"], d["component_id"]) for d in rows(near_dedup.cluster(spark.createDataFrame(texts, "doc_id long, text string")))}
    assert got == components(texts)


@pytest.mark.parametrize("block", [4096, 32])
def test_near_dedup_where_signatures_mislead(spark, monkeypatch, block):
    # No link may be lost for what the full sets refute; with small blocks nothing can branch, and blocks settle the rest.
    monkeypatch.setattr(near_dedup, "signatures", lambda sets: (np.zeros((len(sets), 64), np.uint16), np.zeros((len(sets), 2), np.uint64)))
    monkeypatch.setattr(near_dedup, "DEPTH", 1)
    monkeypatch.setattr(near_dedup, "TREES", 2)
    monkeypatch.setattr(near_dedup, "BLOCK", block)
    r = random.Random(3)
    vocabulary = [f"w{i}" for i in range(400)]
    made = []
    for i in range(0, 120, 2):
        w = [r.choice(vocabulary) for _ in range(60)]
        made += [(i, " ".join(w)), (i + 1, " ".join([*w[:-1], "end"]))]
    for texts in (made[:12], made):  # a node that hands pairs on; a larger one
        got = {d["doc_id"]: (d["n_shingles"], d["component_id"]) for d in rows(near_dedup.cluster(spark.createDataFrame(texts, "doc_id long, text string")))}
        assert got == components(texts)


@pytest.mark.parametrize(("n", "words", "edits", "seed", "block"), [(300, 200, 7, 1, 4096), (300, 200, 9, 2, 128), (500, 150, 6, 3, 4096), (40, 150, 8, 4, 4096)])
def test_near_dedup_groups_of_near_copies(spark, monkeypatch, n, words, edits, seed, block):
    monkeypatch.setattr(near_dedup, "BLOCK", block)
    r = random.Random(seed)
    base = [f"w{r.randrange(4000)}" for _ in range(words)]
    texts = []
    for i in range(n):
        w = list(base)
        for _ in range(r.randrange(edits + 1)):
            w[r.randrange(words)] = f"x{r.randrange(4000)}"
        texts.append((i, " ".join(w)))
    got = {d["doc_id"]: (d["n_shingles"], d["component_id"]) for d in rows(near_dedup.cluster(spark.createDataFrame(texts, "doc_id long, text string")))}
    assert got == components(texts)


def test_components_of_long_chains(spark):
    r = random.Random(6)
    names = r.sample(range(10_000), 300)
    links = [*zip(names[:200], names[1:200]), *zip(names[200:], names[201:])]
    got = {d["node"]: d["component"] for d in rows(near_dedup.components(spark.createDataFrame(links, "a long, b long").repartition(4)))}
    assert got == {x: min(part) for part in (names[:200], names[200:]) for x in part if x != min(part)}


def test_near_dedup_loose_group_as_in_check_h(spark):
    # Copies of one text so far changed that few pairs are links: the components of an exact join.
    r = random.Random(8)
    base = [f"w{r.randrange(4000)}" for _ in range(150)]
    texts = []
    for i in range(400):
        w = list(base)
        for _ in range(r.randrange(1, 12)):
            w[r.randrange(len(w))] = f"n{r.randrange(10**6)}"
        texts.append((i, " ".join(w)))
    got = {d["doc_id"]: (d["n_shingles"], d["component_id"]) for d in rows(near_dedup.cluster(spark.createDataFrame(texts, "doc_id long, text string")))}
    assert got == components(texts)


def test_near_dedup_edges(docs, no_docs):
    got = rows(near_dedup.cluster(docs))
    by = {d["doc_id"]: d for d in got}
    assert len(got) == 12 and by[1]["n_shingles"] == by[3]["n_shingles"] == 0 and by[1]["component_id"] == 1 and by[3]["component_id"] == 3
    assert by[5]["component_id"] == 4 and not by[5]["kept"] and by[9]["component_id"] == 8 and by[6]["n_shingles"] == by[7]["n_shingles"] == 1 and by[7]["component_id"] == 7
    assert near_dedup.cluster(no_docs).count() == 0


# 2: top-k


def test_topk_brute_force_with_ties(spark):
    r = np.random.default_rng(2)
    m = r.normal(size=(120, 8)).astype("f4")
    m[10:60] = m[0]
    v = [(i, [float(x) for x in row]) for i, row in enumerate(m)] + [(200, None), (201, [1.0, None] + [0.0] * 6), (202, [float("nan")] * 8), (203, [float("inf")] * 8)]
    got = collections.defaultdict(list)
    for d in rows(topk.search(spark.createDataFrame(v, "vec_id long, embedding array<float>"), block=16)):
        got[d["query_id"]].append((d["rank"], d["vec_id"], d["score"]))
    q = np.floor(256 * m.astype("f8")).astype(int)
    for i in (0, 50, 100):
        want = sorted(((-int(q[i] @ q[j]), j) for j in range(120) if j != i))[:5]
        assert sorted(got[i]) == [(k + 1, j, -s) for k, (s, j) in enumerate(want)]
    assert set(got) == {0, 50, 100}
    few = spark.createDataFrame(v[:3], "vec_id long, embedding array<float>")
    assert topk.search(few).count() == 2 and topk.search(few.limit(0)).count() == 0


def test_topk_of_wide_scores(spark):
    # The first step is no divisor of the span: a bin that reaches past it counts no score twice.
    v = [(i, [x / 256]) for i, x in enumerate([4, 3548, 503, 502, 501, 500, 499, -5000])]
    frame = spark.createDataFrame(v, "vec_id long, embedding array<double>")
    r = np.random.default_rng(6)
    wide = [(i, [float(x) for x in row]) for i, row in enumerate(r.normal(0, 4, (300, 64)))]
    for data, frame in ((v, frame), (wide, spark.createDataFrame(wide, "vec_id long, embedding array<double>"))):
        q = {i: np.floor(256 * np.array(x)).astype(int) for i, x in data}
        got = collections.defaultdict(list)
        for d in rows(topk.search(frame)):
            got[d["query_id"]].append((d["rank"], d["vec_id"], d["score"]))
        assert set(got) == {i for i in q if i % 50 == 0}
        for i, found in got.items():
            want = sorted((-int(q[i] @ q[j]), j) for j in q if j != i)[:5]
            assert sorted(found) == [(k + 1, j, -s) for k, (s, j) in enumerate(want)]


# 3: HTML


@pytest.mark.parametrize(
    ("page", "text"),
    [
        ("<p>One<p>Two <b>bold</b> x", "One\n\nTwo bold x"), ("<ul><li>a<li>b<ul><li>c</ul></ul>", "- a\n- b\n  - c"), ("<ol start=3><li>q<li>r</ol>", "3. q\n4. r"),
        ("<table><tr><th>Name<th>N<tr><td>alpha<td>1</table>", "Name   N\nalpha  1"), ("<table><tr><td rowspan=2>r<td>2<tr><td>3</table>", "r  2\n   3"), ("<pre>\n  a\n   b</pre>", "  a\n   b"),
        ("a<div hidden>no</div><span style='display: NONE'>no</span><!-- c --><script>x<b></script>b &amp; c", "ab & c"), ("<title>t</title>x<br>y", "x\ny"), ("<p>a</div>b", "ab"), ("a < b <i>c", "a < b c"), ("<a title='x>y'>z</a>", "z"), ("", ""), (None, ""),
        ("<head><title>t</title><p>seen", "seen"), ("<blockquote>q<p>r</blockquote>", "> q\n>\n> r"), ("<dl><dt>t<dd>d</dl>", "t\n  d"), ("<a href=it's>k</a> l", "k l"),
        ("<p>area <math><mi>x</mi><mo>+</mo><annotation>tex</annotation></math> <svg><title>no</title><text>label</text></svg> end", "area x+ label end"),
        ("<div style='visibility:hidden'>a <b style='visibility: visible'>b</b> c<div>d</div></div>", "b"), ("<details>x<summary>s</summary>y</details><details open><summary>t</summary>z</details>", "s\nt\nz"), ("<dialog>no</dialog><dialog open>yes</dialog>", "yes"),
        ("<style>.x, #y{display:none} p.z{visibility:hidden} @media print{.w{display:none}} b .w{display:none}</style><i class='q x'>1</i><i id=y>2</i><p class=z>3<i class=w>4</i></p><b><i class=w>5</i></b><i class=x style='display:inline'>6</i>", "56"),
        ("<style>i{display:none} i.s{display:inline} i.t{display:none !important}</style><i>1</i><i class=s>2</i><i class='s t' style='display:inline'>3</i>", "2"), ("<p hidden style='display:block'>x</p>", "x"),
    ],
)
def test_html(spark, page, text):
    got = rows(html_text.extract(spark.createDataFrame([(1, page)], "page_id long, html string")))
    assert got == [{"page_id": 1, "text": text, "n_chars": len(text), "n_lines": text.count("\n") + bool(text)}]


def test_html_shows_all_visible_words():
    # Random trees whose visible words are known from how they were made.
    r = random.Random(2)
    count = itertools.count()

    def make(depth, shown):
        out, words = [], []
        for _ in range(r.randrange(1, 4)):
            if r.random() < 0.5 or depth > 5:
                word = f"w{next(count)}"
                out.append(f" {word} ")
                words += [word] * shown
                continue
            how = r.choice(["", "", " hidden", " style='display:none'", " class=gone", " style='visibility:hidden'", " style='visibility:visible'", " class='a veil'"])
            state = {" style='visibility:hidden'": False, " class='a veil'": False, " style='visibility:visible'": True}.get(how, shown)
            inner, own = make(depth + 1, state)
            if how in (" hidden", " style='display:none'", " class=gone"):
                own = []
            name = r.choice(["div", "p", "span", "b", "section", "ul", "table", "blockquote", "details"])
            if name == "ul":
                inner = f"<li>{inner}"
            elif name == "table":
                inner = f"<tr><td>{inner}"
            elif name == "details":
                inner = f"<summary>{inner}</summary>no"
            elif name == "p":
                name = "div"
            out.append(f"<{name}{how}>{inner}</{name}>")
            words += own
        return "".join(out), words

    for _ in range(300):
        body, words = make(0, True)
        page = f"<style>.gone{{display:none}} .veil{{visibility:hidden}}</style>{body}"
        got = [w for w in html_text.render(page).split() if w.startswith("w")]
        assert sorted(got) == sorted(words), page


def test_html_edges(spark):
    pages = spark.createDataFrame([(1, "<p>x", "a"), (1, "<p>x", "a"), (None, "", "b")], "page_id long, html string, text string")
    assert sorted((d["page_id"] or 0, d["text"], d["n_chars"], d["n_lines"]) for d in rows(html_text.extract(pages))) == [(0, "", 0, 0), (1, "x", 1, 1), (1, "x", 1, 1)]
    assert html_text.extract(pages.limit(0)).count() == 0


def test_html_deep_and_whole():
    assert html_text.render("<div>" * 5000 + "x" + "</div>" * 5000) == "x"
    long = "".join(f"<p>w{i}</p>" for i in range(5000))
    assert html_text.render(long).split() == [f"w{i}" for i in range(5000)]


# 4: language model


def test_lm_base_is_exact_and_model_learns(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    got = {d["doc_id"]: d for d in rows(lm.score(docs, RANKS))}
    data = {r["doc_id"]: (r["text"] or "").encode().lower().split() for r in docs.collect()}
    counts = collections.Counter()
    for i, w in data.items():
        if zlib.crc32(str(i).encode()) % 5 != 1:
            counts.update([*w, b""])
    total, kinds = sum(counts.values()), len(counts)
    for i, w in data.items():
        d = got[i]
        assert (d["held_out"], d["n_tokens"], d["n_known"], d["train_tokens"]) == (zlib.crc32(str(i).encode()) % 5 == 1, len(w) + 1, sum(counts[x] > 0 for x in [*w, b""]), total)
        assert d["base_score"] == pytest.approx(sum(np.log10((counts[x] + 0.5) / (total + 0.5 * (kinds + 1))) for x in [*w, b""]), abs=1e-6)
        assert -1e5 < d["score"] < 0


def small_model(seed=0, words=(b"the", b"cat", b"")):
    r = np.random.default_rng(seed)
    counts = r.integers(0, 3, lm.ENDS_AT + 2 * lm.DEEP * (lm.PIECES + 1)).astype(float)
    by_class = r.integers(0, 9, (len(words), lm.CLASSES)).astype(np.float32)
    model = lm.Model(RANKS, list(words), by_class.sum(1), int(by_class.sum()), len(words), by_class, by_class.sum(0).astype(float) + 5, counts)
    for k in ("end", "sort", "member"):
        model.layer.p[k] = r.normal(0, 0.3, model.layer.p[k].shape).astype(np.float32)
    return model


def test_lm_gradient_is_right():
    model, r = small_model(), np.random.default_rng(0)
    layer = model.layer
    layer.p = {k: v.astype(np.float64) for k, v in layer.p.items()}
    ids, share, mask = r.integers(0, 50, (2, 7)), r.random((2, 7, lm.CLASSES + 2)), r.random((2, 7)) < 0.7
    target, depth = np.where(r.random((2, 7)) < 0.6, r.integers(0, 50, (2, 7)), -1), r.integers(0, 4, (2, 7))
    target[0, 1], depth[0, 1], target[1, 2] = lm.PIECES, 2, 7
    parts = model.bigrams, ids, share, mask, target, depth
    _, g = layer.gradient(*parts)
    for name, at in (("q", (1, 2)), ("k", (0, 1)), ("v", (2, 0)), ("o", (3, 1)), ("b", (2,)), ("at", (2, 1)), ("e", (int(ids[0, 1]), 0)), ("end", (3,)), ("sort", (4, 1)), ("member", (0, 5, 7))):
        loss = []
        for step in (1e-4, -2e-4):
            layer.p[name][at] += step
            loss.append(layer.gradient(*parts)[0])
        layer.p[name][at] += 1e-4
        assert (loss[0] - loss[1]) / 2e-4 == pytest.approx(g[name][at], rel=3e-2, abs=1e-4), name


def plain_score(model, words, more):
    """A text's log10 probability, id by id and without batches; more: counts by class of words outside the table."""
    layer, big, spell = model.layer.p, model.bigrams, lm.speller(RANKS)
    ids, begin, word_of = [], [], []
    for k, w in enumerate([*words, b""]):
        begin.append(len(ids))
        ids += spell(w)
        word_of += [k] * (len(ids) - begin[-1])
    step = lm.WINDOW - lm.SHOWN_AGAIN
    before = [lm.PIECES, *ids[:-1]]
    last = max(0, -(-(len(ids) - lm.SHOWN_AGAIN) // step) - 1)

    def state(t):
        start = min(max(0, (t - lm.SHOWN_AGAIN) // step), last) * step
        x = [layer["e"][before[i]] + layer["at"][i - start] for i in range(start, t + 1)]
        a = [float((x[-1] @ layer["q"]) @ (y @ layer["k"])) / lm.WIDTH**0.5 for y in x]
        e = np.exp(np.array(a) - max(a))
        return np.concatenate([x[-1], sum(w * (y @ layer["v"]) for w, y in zip(e / e.sum(), x))])

    softmax = lambda z: np.exp(z - z.max()) / np.exp(z - z.max()).sum()
    total, seen = 0.0, collections.Counter()
    for k, w in enumerate([*words, b""]):
        gate = softmax(state(begin[k]) @ layer["o"] + layer["b"])
        p = gate[1] * seen[w] / (k + 1)
        if w in model.place:
            n = model.by_class[model.place[w]]
        else:
            n, spelling = np.array(more.get(w, [0] * lm.CLASSES)), np.longdouble(1)  # its exponent reaches further than a double's
            for t in [i for i, k2 in enumerate(word_of) if k2 == k]:
                h, depth = state(t), t - begin[k]
                if depth:
                    ends = 1 / (1 + np.exp(-(big.end[before[t], min(depth, lm.DEEP - 1)] + h @ layer["end"])))
                    spelling *= ends if ids[t] == lm.PIECES else 1 - ends
                if ids[t] != lm.PIECES:
                    c, m = divmod(ids[t], lm.SIDE)
                    spelling *= softmax(big.sort[before[t]] + h @ layer["sort"])[c] * softmax(big.member[before[t], c] + h @ layer["member"][c])[m]
            p += gate[0] * (spelling if w else 10**lm.END_ALONE)
        p += sum(gate[2 + c] * max(0, n[c] - lm.DISCOUNT) / model.class_totals[c] for c in range(lm.CLASSES))
        total += float(np.log10(np.longdouble(p)))
        seen[w] += 1
    return total


def test_lm_score_is_the_plain_one():
    r = random.Random(3)
    pool = [b"the", b"cat", b"zyx", b"extraordinarily", "日本語".encode(), b"a", b"unheard-of", b"xq" * 60]
    texts = [[r.choice(pool) for _ in range(n)] for n in (0, 1, 5, 60, 200)]
    for words in ((b"the", b"cat", b""), (b"the",)):
        model = small_model(1, words)
        more = {b"zyx": [1, 0, 2, 0, 0, 3], b"a": [4] * lm.CLASSES}
        model.ready()
        numbers = model.numbers(texts)
        values, text, word, value, weights = model.score(numbers)
        got = np.array(values)
        for t, w, v, g in zip(text, word, value, weights):
            n = more.get(model.names[w], [0] * lm.CLASSES)
            share = sum(g[c] * max(0, n[c] - lm.DISCOUNT) for c in range(lm.CLASSES))
            got[t] += np.log10(10**v + share) if share else v
        assert got == pytest.approx([plain_score(model, t, more) for t in texts], rel=2e-4)


def test_lm_spelling_is_a_distribution():
    # After any ids, the classes' and members' probabilities add up to one.
    model, r = small_model(2), np.random.default_rng(1)
    before, h = r.integers(0, lm.PIECES, 3), r.normal(0, 1, (3, 2 * lm.WIDTH)).astype(np.float32)
    for i in range(3):
        n = lm.PIECES + 1
        logs = model.layer.spelt(model.bigrams, np.repeat(h[i : i + 1], n, 0), np.full(n, before[i]), np.arange(n), np.full(n, 2))
        assert np.exp(logs).sum() == pytest.approx(1, abs=1e-4)


def test_lm_fits_in_tasks_and_averages(spark, monkeypatch):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    monkeypatch.setattr(lm, "FIRST_DOCS", 20)
    monkeypatch.setattr(lm, "FIT_SHARE", 1.0)
    monkeypatch.setattr(lm, "TABLE", 300)  # most words get their classes' shares by the join
    got = rows(lm.score(docs.repartition(7), RANKS))
    held = [d for d in got if d["held_out"]]
    assert len(got) == docs.count() and sum(d["score"] for d in held) > -5 * sum(d["n_tokens"] for d in held)
    rows_ = [(3, np.full(4, 1.0, np.float32).tobytes()), (1, np.full(4, 5.0, np.float32).tobytes())] * 40
    assert np.frombuffer(lm._averaged(spark.createDataFrame(rows_, "windows long, params binary")), np.float32).tolist() == [2.0] * 4


def test_lm_sees_only_what_stands_before():
    layer = lm.Layer(4)
    a = np.arange(20)[None]
    b = a.copy()
    b[0, 12:] = 3
    assert np.allclose(layer.attended(a)[0][0, :12], layer.attended(b)[0][0, :12])


def test_lm_reads_every_subword_id():
    model = lm.Model(RANKS, [], np.zeros(0), 0, 0, np.zeros((0, lm.CLASSES), np.float32), np.zeros(lm.CLASSES), np.zeros(lm.ENDS_AT + 2 * lm.DEEP * (lm.PIECES + 1)))
    model.ready()
    text = [b"extraordinarily", b"a", "日本語".encode()]
    ids, first = model.laid(model.numbers([text])[0])
    spell = lm.speller(RANKS)
    assert ids.tolist() == [i for w in [*text, b""] for i in spell(w)] and first.tolist() == list(itertools.accumulate([0, *[len(spell(w)) for w in text]]))
    # Two words that begin alike leave different contexts.
    one, two = (model.laid(model.numbers([[w, b"a"]])[0])[0].tolist() for w in (b"extraordinary", b"extraordinarily"))
    assert one != two


def test_lm_beats_the_base_on_unseen_documents(spark):
    held = [d for d in rows(lm.score(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), RANKS)) if d["held_out"]]
    assert sum(d["score"] for d in held) > sum(d["base_score"] for d in held)


def test_lm_edges(docs, no_docs):
    got = rows(lm.score(docs, RANKS))
    by = {d["doc_id"]: d for d in got}
    assert len(got) == 12 and by[1]["n_tokens"] == by[2]["n_tokens"] == by[3]["n_tokens"] == 1 and lm.score(no_docs, RANKS).count() == 0
    assert [d["score"] for d in got if d["doc_id"] == 4][0] == [d["score"] for d in got if d["doc_id"] == 4][1] and all(np.isfinite(d["score"]) for d in got)
    unnamed = rows(lm.score(docs.withColumn("doc_id", lm.F.lit(None).cast("long")).withColumn("row", lm.F.lit(1)).withColumn("word", lm.F.lit("w")), RANKS))
    assert len(unnamed) == 12 and not any(d["held_out"] for d in unnamed)


def test_lm_scores_words_of_any_length(spark):
    # Two words whose probabilities no floating-point number holds still differ, by about as much as they are longer.
    one, two = [i for i in range(100, 200) if zlib.crc32(str(i).encode()) % 5 == 1][:2]  # held out
    docs = spark.createDataFrame([(i, "a b c " * 20, "en") for i in range(20)] + [(one, "zq" * 2000, "en"), (two, "zq" * 4000, "en")], "doc_id long, text string, lang string")
    by = {d["doc_id"]: d["score"] for d in rows(lm.score(docs, RANKS))}
    assert -1e6 < by[two] < 1.8 * by[one] < -1000


# 5: quality


def test_quality_brute_force(spark, docs):
    data = spark.read.parquet(f"{SF}/documents.parquet")
    for frame in (data, docs):
        text = dict(frame.select("doc_id", "text").collect())
        for d in rows(quality.judge(frame)):
            t = text[d["doc_id"]] or ""
            w = WORD.findall(t)
            grams = collections.Counter(zip(w, w[1:], w[2:]))
            twice = {i + k for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for k in range(3)}
            lines = [x for x in t.split("\n") if WORD.search(x)]
            want = len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(twice)
            assert tuple(d[k] for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == want
            assert d["base_failed"] == (len(w) < 50 or 100 * len(twice) > 50 * len(w))


def test_quality_keeps_good_and_rejects_bad(spark):
    label = dict(spark.read.parquet("/root/testdata/sf0.01/labels.parquet").select("doc_id", "quality").collect())
    judged = [d for d in rows(quality.judge(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))) if d["doc_id"] in label and not d["base_failed"]]
    assert all(d["kept"] for d in judged if label[d["doc_id"]]) and not any(d["kept"] for d in judged if not label[d["doc_id"]])


# 6: secrets


def test_secrets_brute_force(spark, docs):
    data = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").union(docs.select("doc_id", "text"))
    text = collections.defaultdict(set)
    for i, t in data.collect():
        text[i].add(t or "")
    for d in rows(secrets.scan(data)):
        options = []
        for t in text[d["doc_id"]]:
            spans = [(m.start(), k, m.end()) for k, r in enumerate(secrets.RULES) for m in re.finditer(r.pattern, t, re.ASCII) if len(m[r.group]) >= r.least]
            line = lambda s: ",".join(f"{secrets.RULES[k].kind}:{a}:{b}" for a, k, b in sorted(s))
            options.append((line(spans), hashlib.sha256(line([s for s in spans if s[1] < 3]).encode()).hexdigest()))
        assert (d["spans"], d["base_sha256"]) in options


def test_ledger_scans_unseen_blobs_once(spark, docs, tmp_path):
    ledger = str(tmp_path / "ledger")
    first = rows(secrets.scan(docs, ledger))
    seen = spark.read.parquet(ledger).select("blob").distinct().count()
    n = spark.read.parquet(ledger).count()
    assert len(rows(secrets.scan(docs, ledger))) == len(first) and spark.read.parquet(ledger).count() == n, "nothing is scanned again"
    more = docs.union(docs.limit(1).selectExpr("99L AS doc_id", "'token=abcdefgh1'", "lang", "source", "n", "key", "h", "spans", "n_chars"))
    again = rows(secrets.scan(more, ledger))
    assert spark.read.parquet(ledger).count() == n + 1 and len(again) == len(first) + 1 and seen == 9
    assert [d["n_assign"] for d in again if d["doc_id"] == 99] == [1]
    clean = {d["doc_id"]: d["text"] for d in rows(secrets.redact(docs))}
    assert clean[11] == "[SECRET]' [SECRET] [SECRET]" and clean[4] == "Alpha beta gamma delta." and clean[1] is None


def test_key_blocks_are_masked_whole(spark):
    body = "\n".join("MIIEpAIBAAKCAQEA" + "x" * 48 for _ in range(20))
    texts = [f"a\n-----BEGIN RSA PRIVATE KEY-----\n{body}\n-----END RSA PRIVATE KEY-----\nb", f"a\n-----BEGIN PRIVATE KEY-----\n{body}\nb c", "-----BEGIN PRIVATE KEY----- and text - more"]
    got = rows(secrets.redact(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id"))
    assert [d["text"] for d in got] == ["a\n[SECRET]\nb", "a\n[SECRET]\nb c", "[SECRET] and text - more"]


def test_null_ids_are_scanned_and_masked(spark):
    docs = spark.createDataFrame([(None, "token=abcdefgh1"), (None, "clean"), (3, "clean"), (None, "secret=abcdefgh2"), (4, "secret=abcdefgh2")], "doc_id long, text string")
    assert sorted((d["doc_id"] or 0, d["n_assign"], d["spans"]) for d in rows(secrets.scan(docs))) == [(0, 0, ""), (0, 1, "assign:0:15"), (0, 1, "assign:0:16"), (3, 0, ""), (4, 1, "assign:0:16")]
    assert sorted(d["text"] for d in rows(secrets.redact(docs))) == ["[SECRET]"] * 3 + ["clean"] * 2
    assert sorted((d["doc_id"] or 0, d["component_id"] or 0, d["kept"]) for d in rows(near_dedup.cluster(docs))) == [(0, 0, True)] * 3 + [(3, 3, True), (4, 4, True)]


# 7: repeated strings


def cut(texts, least):
    seen = collections.Counter(t[i : i + least] for t in texts for i in range(len(t) - least + 1))
    out = []
    for t in texts:
        gone = [False] * len(t)
        for i in range(len(t) - least + 1):
            if seen[t[i : i + least]] > 1:
                gone[i : i + least] = [True] * least
        runs = sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone))
        out.append((len(t), sum(gone), runs, hashlib.sha256(bytes(b for b, g in zip(t, gone, strict=True) if not g)).hexdigest()))
    return out


def passages():
    r = random.Random(9)
    line = lambda n: "".join(r.choice("abcdefgh é\n") for _ in range(n))
    shared = [line(n) for n in (150, 190, 230, 400, 900)]
    texts = [line(r.randrange(50, 700)) + r.choice(shared) + line(r.randrange(300)) + r.choice(shared)[r.randrange(60) :] + line(40) for _ in range(60)]
    base = line(1500)
    for _ in range(90):  # near copies
        t = list(base)
        for _ in range(r.randrange(6)):
            t[r.randrange(len(t))] = "#"
        texts.append("".join(t))
    return [*texts, "ab" * 400, "q" * 199, "q" * 200, "q" * 900, line(300) * 2, ""]


@pytest.mark.parametrize("crowd", [32_768, 20, 1])
def test_repeats_brute_force(spark, monkeypatch, crowd):
    # Long runs of one byte, near copies, and a passage in a third of the documents; with small parts, seeds are split.
    monkeypatch.setattr(suffix_dedup, "CROWD", crowd)
    r = random.Random(12)
    common = "".join(r.choice("abcdefgh \n") for _ in range(260))
    texts = [*passages(), *["".join(r.choice("abcdefgh") for _ in range(r.randrange(300))) + common + "".join(r.choice("abcdefgh") for _ in range(r.randrange(300))) for _ in range(75)]]
    got = {d["doc_id"]: (d["n_bytes"], d["n_removed"], d["n_spans"], d["kept_sha256"]) for d in rows(suffix_dedup.remove(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")))}
    want = cut([t.encode() for t in texts], 200)
    assert [got[i] for i in range(len(texts))] == want


def test_groups_hold_all_occurrences(spark):
    texts = [t.encode() for t in passages()]
    docs = suffix_dedup.keyed(spark.createDataFrame([(i, t.decode()) for i, t in enumerate(texts)], "doc_id long, text string")).drop("doc_id")
    of = {bytes(d["key"]): bytes(d["data"]) for d in rows(docs)}
    found = collections.defaultdict(set)
    for d in rows(suffix_dedup.groups(docs)):
        found[bytes(d["grp"])].add((d["length"], bytes(d["key"]), d["start"]))
    covered = {k: bytearray(len(t)) for k, t in of.items()}
    for members in found.values():
        strings = {of[k][a : a + n] for n, k, a in members}
        assert len(strings) == 1 and len(members) > 1 and len(next(iter(strings))) == next(iter(members))[0] >= 200
        for n, k, a in members:
            covered[k][a : a + n] = b"x" * n
    gone = {k: sum(map(bool, v)) for k, v in covered.items()}
    want = cut(list(of.values()), 200)
    assert [gone[k] for k in of] == [w[1] for w in want]


def test_repeat_groups_of_small_surroundings(monkeypatch):
    # All strings over a seed that occur twice, and groups that are maximal to both sides.
    monkeypatch.setattr(suffix_dedup, "LEAST", 12)
    monkeypatch.setattr(suffix_dedup, "REACH", 8)
    r = random.Random(4)
    for _ in range(300):
        around = [("".join(r.choice("ab") for _ in range(seed)) + "cdef" + "".join(r.choice("ab") for _ in range(r.randrange(9))), seed) for seed in (r.randrange(9) for _ in range(r.randrange(2, 8)))]
        want = {}
        for left, right in itertools.product(range(9), range(4, 13)):
            if left + right >= 12:
                at = collections.defaultdict(list)
                for i, (t, seed) in enumerate(around):
                    if seed >= left and len(t) - seed >= right:
                        at[t[seed - left : seed + right]].append(i)
                for own in at.values():
                    before = {around[i][0][around[i][1] - left - 1] if around[i][1] > left else -i for i in own}
                    behind = {around[i][0][around[i][1] + right] if len(around[i][0]) > around[i][1] + right else -i for i in own}
                    if len(own) > 1 and len(before) > 1 and len(behind) > 1:
                        want[left, right, tuple(own)] = 1
        got = {(a, b, tuple(sorted(m))): 1 for a, b, m, maximal in suffix_dedup.repeat_groups([(t.encode(), seed) for t, seed in around]) if maximal}
        assert got == want


def test_repeats_edges(docs, no_docs):
    got = rows(suffix_dedup.remove(docs))
    by = {d["doc_id"]: d for d in got}
    assert len(got) == 12 and by[8]["n_removed"] == by[8]["n_bytes"] == by[9]["n_removed"] and by[4]["n_removed"] == 0 and by[1]["n_bytes"] == 0
    assert suffix_dedup.remove(no_docs).count() == 0


# 8: byte-level BPE


def test_bpe_is_the_librarys_and_comes_back():
    import tiktoken

    bpe = byte_bpe.ByteBpe(RANKS, public.PATTERN)
    library = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=bpe.fst.ranks, special_tokens={})
    for t in hard_texts():
        ids = bpe.encode(t)
        assert np.frombuffer(ids, "<u4").tolist() == library.encode_ordinary(t)
        assert "".join(bpe.decode(ids, 3)) == t


def test_transducer_settles_and_forgets():
    fst = byte_bpe.Transducer(byte_bpe.read_ranks(RANKS), most_states=40)
    for t in (b"ab" * 3000, b"theretherein" * 500, bytes(range(256)) * 8):
        assert fst.encode(t, settle=64) == byte_bpe.Transducer(fst.ranks).encode(t, settle=1 << 20)


def test_splitter_is_the_same_on_plain_text():
    s, r = Splitter(public.PATTERN), random.Random(8)
    for _ in range(300):
        t = "".join(chr(r.choice(Splitter.PLAIN)) for _ in range(40))
        assert s.is_plain(t) and s._plain.findall(t) == s._full.findall(t)


# 9: token counts


def test_token_counts_are_the_librarys(spark, docs):
    from tokenizers import Tokenizer, models

    pieces = token_counts.read_pieces(PIECES)
    library, own = Tokenizer(models.Unigram(pieces, 0, True)), token_counts.Counter(pieces)
    for t in hard_texts():
        assert own.count(t)[0] == (len(library.encode("▁" + t.replace(" ", "▁")).ids) if t else 0)
    assert {d["doc_id"]: d["n_tokens"] for d in rows(token_counts.count(docs, PIECES))}[1] == 0


# 10: packing


def test_word_ids_are_the_librarys():
    words = packing.WordIds(WORDS)
    for t in hard_texts():
        assert np.frombuffer(words.encode(t), "<u4").tolist() == words.whole.encode(t, add_special_tokens=False).ids


def test_packing_is_whole_and_full(spark, docs, no_docs):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(WORDS)
    for frame in (spark.read.parquet(f"{SF}/documents.parquet"), docs.dropDuplicates(["doc_id"])):
        text = {r["doc_id"]: r["text"] or "" for r in frame.collect()}
        got = rows(packing.pack(frame, WORDS, keep_ids=True))
        by_doc, by_sequence = collections.defaultdict(list), collections.defaultdict(list)
        for d in got:
            by_doc[d["doc_id"]].append(d)
            by_sequence[d["sequence_id"]].append(d)
            assert d["ids_crc32"] == zlib.crc32(d["ids"]) and len(d["ids"]) == 4 * d["length"]
        assert set(by_doc) == set(text)
        for i, parts in by_doc.items():
            parts.sort(key=lambda d: d["start"])
            assert np.frombuffer(b"".join(d["ids"] for d in parts), "<u4").tolist() == [*library.encode(text[i], add_special_tokens=False).ids, 1]
            assert [d["start"] for d in parts] == list(itertools.accumulate([0, *[d["length"] for d in parts[:-1]]])) and {d["doc_tokens"] for d in parts} == {sum(d["length"] for d in parts)}
        for parts in by_sequence.values():
            parts.sort(key=lambda d: d["offset"])
            total = sum(d["length"] for d in parts)
            assert [d["offset"] for d in parts] == list(itertools.accumulate([0, *[d["length"] for d in parts[:-1]]])) and total <= 2048 and total & (total - 1) == 0
    assert packing.pack(no_docs, WORDS).count() == 0


def test_step_groups_are_even_over_tasks(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").repartition(5)
    got = rows(packing.pack(docs, WORDS, group_tokens=8192).select("sequence_id", "tier", "step_group", "length"))
    groups, tier = collections.Counter(), {}
    for d in got:
        groups[d["step_group"]] += d["length"]
        tier.setdefault(d["tier"], set()).add(d["step_group"])
    for t, own in tier.items():
        assert [groups[g] for g in sorted(own)][:-1] == [max(t, 8192)] * (len(own) - 1)


def test_packing_of_repeated_rows(spark):
    docs = spark.createDataFrame([(1, "one two three")] * 3 + [(2, None)], "doc_id long, text string")
    got = rows(packing.pack(docs, WORDS))
    whole = {d["doc_id"]: d["doc_tokens"] for d in got}
    lengths = collections.Counter()
    for d in got:
        lengths[d["doc_id"]] += d["length"]
    assert lengths == {1: 3 * whole[1], 2: 1} and whole[2] == 1


def test_edges_of_the_encoders(spark, docs, no_docs):
    import tiktoken

    library = tiktoken.Encoding("x", pat_str=public.PATTERN, mergeable_ranks=byte_bpe.read_ranks(RANKS), special_tokens={})
    text = {(r["doc_id"], r["text"] or "") for r in docs.collect()}
    want = sorted((i, len(library.encode_ordinary(t)), hashlib.sha256(np.array(library.encode_ordinary(t), "<u4").tobytes()).hexdigest(), hashlib.sha256(t.encode()).hexdigest()) for i, t in text)
    got = rows(byte_bpe.encode(docs, RANKS, public.PATTERN))
    assert sorted({(d["doc_id"], d["n_tokens"], d["ids_sha256"], d["decoded_sha256"]) for d in got}) == want and len(got) == 12
    assert byte_bpe.encode(no_docs, RANKS, public.PATTERN).count() == 0 and token_counts.count(no_docs, PIECES).count() == 0
    assert quality.judge(no_docs).count() == 0 and secrets.scan(no_docs).count() == 0


def test_topk_of_repeats_and_clashing_names(spark):
    vectors = spark.createDataFrame([(50, [1.0, 0.0]), (50, [1.0, 0.0]), (1, [0.5, 0.5]), (2, [0.5, 0.5]), (3, None), (4, [float("nan"), 1.0])], "vec_id long, embedding array<float>")
    got = rows(topk.search(vectors.selectExpr("*", "1 AS score", "2 AS rank", "3 AS query_id", "4 AS bin")).distinct())
    assert {(d["query_id"], d["vec_id"]) for d in got} <= {(50, 1), (50, 2), (50, 50)} and all(d["vec_id"] not in (3, 4) for d in got)
    assert [d["vec_id"] for d in sorted(got, key=lambda d: d["rank"]) if d["vec_id"] != 50][:2] == [1, 2]
