import random
import zlib

import numpy as np
from heatlens import _tokenizer_assets as public

from heatlens.llm import lm

RANKS = public.path("byte_bpe_50k.tiktoken")


def test_layer_is_fitted_on_all_learning_documents(spark, monkeypatch):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").repartition(3)
    monkeypatch.setattr(lm, "FIRST_DOCS", 20)
    seen, averaged = [], lm._averaged
    monkeypatch.setattr(lm, "_averaged", lambda steps: seen.append(sum(r["windows"] for r in steps.select("windows").collect())) or averaged(steps))
    lm.score(docs, RANKS).count()
    spell, want = lm.speller(RANKS), 0
    for d in docs.collect():
        if zlib.crc32(str(d["doc_id"]).encode()) % 5 != 1:
            n = sum(len(spell(w)) for w in [*lm.tokens((d["text"] or "").encode()), lm.END])
            want += len(lm.Model.windows(np.zeros(n, np.int64))[0])
    assert seen == [want]


def small_model():
    r, words = np.random.default_rng(4), [b"the", b"cat", b""]
    by_class = r.integers(0, 9, (len(words), lm.CLASSES)).astype(np.float32)
    model = lm.Model(RANKS, words, by_class.sum(1), int(by_class.sum()), len(words), by_class, by_class.sum(0).astype(float) + 5, r.integers(0, 3, lm.ENDS_AT + 2 * lm.DEEP * (lm.PIECES + 1)).astype(float))
    model.ready()
    return model


def some_texts():
    r, pool = random.Random(6), [b"the", b"cat", b"zyx", b"extraordinarily", "日本語".encode(), b"a", b"xq" * 90]
    return [[r.choice(pool) for _ in range(n)] for n in (0, 1, 7, 90, 400, 0, 33)]


def test_each_window_takes_part_in_one_step(monkeypatch):
    model, taken, real = small_model(), [], lm.Layer.gradient_at
    lessons = [*model.lessons(some_texts(), [0, 1, 2, 3, 4, 5, 0], some=2)]
    monkeypatch.setattr(lm.Layer, "gradient_at", lambda self, bigrams, ids, *rest: taken.extend(map(tuple, ids.tolist())) or real(self, bigrams, ids, *rest))
    windows, _ = model.fit(lessons, 0.004, batch=8)
    assert windows == len(taken) and sorted(taken) == sorted(tuple(w) for lesson in lessons for w in lesson[0].tolist())


def test_long_texts_are_learnt_in_smaller_groups():
    model, texts = small_model(), [[b"the"] * n for n in (5, 5, 300, 1, 150, 2, 0, 0, 0)]
    groups = [int(lesson[4].sum()) for lesson in model.lessons(texts, [0] * 9, some=3, most=100)]
    assert groups == [5 + 5 + 2, 301, 2, 151, 2 + 0 + 0 + 3, 1] and not [*model.lessons([], [])]


def test_texts_in_one_string_are_as_one_by_one():
    model, texts = small_model(), some_texts()
    numbers = model.numbers(texts)
    flat, text, ids, first, before, w, where = model.strung(numbers)
    for i, (own, begin) in enumerate(zip(numbers, np.cumsum([0, *(len(model.laid(t)[0]) for t in numbers)]))):
        one, starts = model.laid(own)
        part = slice(begin, begin + len(one))
        windows, at, column = model.windows(one)
        assert (flat[text == i] == own).all() and (ids[part] == one).all() and (first[text == i] - begin == starts).all()
        assert (w[where[part] // lm.WINDOW] == windows[at]).all() and (where[part] % lm.WINDOW == column).all() and before[part].tolist() == [lm.PIECES, *one[:-1]]
    assert len(w) == sum(len(model.windows(model.laid(t)[0])[0]) for t in numbers)
    together, alone = model.lesson(numbers, list(range(5)) + [0, 1]), [model.lesson([t], [k]) for t, k in zip(numbers, [0, 1, 2, 3, 4, 0, 1])]
    for a, b in zip(together, zip(*alone)):
        assert np.allclose(a, np.concatenate(b), rtol=1e-5)
    # Long words are spelt, so that some windows ask for every place and some for few.
    assert together[1].max() == lm.WINDOW > 2 * together[1][together[1] > 0].min()


def test_places_that_are_asked_see_as_all_do():
    layer, r = small_model().layer, np.random.default_rng(2)
    ids, asked = r.integers(0, 50, (300, lm.WINDOW)), r.random((300, lm.WINDOW)) < r.random((300, 1)) ** 3
    asked[5] = False
    assert np.allclose(layer.seen(ids, asked), layer.attended(ids)[0][asked], atol=1e-5)


def test_bigrams_alone_are_the_spelling_without_corrections():
    model, r = small_model(), np.random.default_rng(3)
    before, target, depth = r.integers(0, lm.PIECES + 1, 500), np.where(r.random(500) < 0.3, lm.PIECES, r.integers(0, lm.PIECES, 500)), r.integers(1, 20, 500)
    depth[target < 1000] = 0
    plain = lm.Layer(1).spelt(model.bigrams, np.zeros((500, 2 * lm.WIDTH), np.float32), before, target, depth)
    assert np.allclose(model.bigrams.of(before, target, depth) * lm.LOG10, plain, atol=1e-4)
