"""Language-model scores from a causal self-attention model over subword ids, trained with numpy.

The text is its words in lower case and one end. The model gives each word, from all
subword ids before it, a mixture of word distributions: word frequencies by class of document, the words
before in the same text, and, for words that the frequent words' table lacks, a spelling. The mixture's
weights are the softmax of one causal self-attention layer, read where the word begins. The spelling predicts the word's
subword ids one by one from the same layer, each where it stands: whether the word ends, else a class of ids, else an id of the class, by softmaxes
that correct the corpus' bigrams of ids with what attention gives. Windows of ids overlap;
each id is scored once, in the window that shows most of what stands before it, by
masked attention over a batch of windows.

What the corpus gives is gathered over all learning documents: counts of every word (by
class), from which come the base scores, the class shares of every word, those outside the table by a join, and the
spelling bigrams of all distinct words. The layer is fitted on all learning documents where they lie: every task takes its
steps over the windows of its documents, each in one step, and the tasks' parameters are averaged, weighted by their windows. What all tasks set out from
are parameters of a first run over a few documents (``FIRST_DOCS``).

Sizes that are sent to all: ``TABLE`` words, bigrams of ``PIECES`` ids, the layer.
Classes are the ``CLASSES`` - 1 most frequent values of a column and one for the rest.

Defined results: a null or empty text is its end alone; a table without learning documents
gives all words the untrained spelling; repeated rows are scored each; a null id
is held in; other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from itertools import chain, pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import shared, stored, tidy

#: Ranks of the vocabulary that spell words, frequent words in the table, and classes of documents.
PIECES = 2048
TABLE = 200_000
CLASSES = 6
#: Documents of the run that gives the tasks their first parameters, and the share of all learning documents that the layer is fitted on: all.
FIRST_DOCS, FIT_SHARE = 1000, 1.0
#: Ids of a window, those that the next window shows again, and the layer's width.
WINDOW, SHOWN_AGAIN, WIDTH = 40, 10, 16
#: Places in a word that are told apart for its end, and where the counts of ends follow those of bigrams.
DEEP, ENDS_AT = 12, (PIECES + 1) ** 2
#: Ids of a class of the spelling's softmax, and their classes.
SIDE = 46
SORTS = -(-PIECES // SIDE)
#: Taken off each count: how often a word was seen says a little too much of how often it comes again.
DISCOUNT = 0.6
#: log10 probability of a text's end where no text was learnt from.
END_ALONE = -6.0
END = b""  # no word is empty
LOG10 = float(np.log(10))
_BEFORE = np.tri(WINDOW, dtype=np.float32)


def speller(path: str):
    """Word to subword ids, closed by the id of a word's end (``PIECES``)."""
    import tiktoken

    from .byte_bpe import read_ranks

    ranks = {k: v for k, v in read_ranks(path).items() if v < PIECES}
    bpe = tiktoken.Encoding("spelling", pat_str=r"(?s).+", mergeable_ranks=ranks, special_tokens={})
    encode = bpe._core_bpe.encode_single_piece
    return lambda w: [*encode(b" " + w), PIECES] if w else [PIECES]


def _log_sums(z: np.ndarray) -> np.ndarray:
    """Logarithms of the sums of exponentials, by rows; z stays below the overflow of its exponentials."""
    return np.log(np.exp(z) @ np.ones(z.shape[1], z.dtype))


def _spread(sizes: np.ndarray) -> np.ndarray:
    """0, 1 .. below each of the sizes, one run after the other."""
    return np.arange(int(sizes.sum())) - np.repeat(np.cumsum(sizes) - sizes, sizes)


class Layer:
    """Causal self-attention over ids; the mixture's weights and the spelling's corrections at each place."""

    def __init__(self, outputs: int, seed: int = 7):
        r = np.random.default_rng(seed)
        d = WIDTH
        self.p = {
            "e": r.normal(0, 0.3, (PIECES + 1, d)), "at": r.normal(0, 0.1, (WINDOW, d)), "q": r.normal(0, d**-0.5, (d, d)), "k": r.normal(0, d**-0.5, (d, d)), "v": r.normal(0, d**-0.5, (d, d)), "o": r.normal(0, 0.3, (2 * d, outputs)), "b": np.zeros(outputs),
            # The spelling starts as the bigrams say.
            "end": np.zeros(2 * d), "sort": np.zeros((2 * d, SORTS)), "member": np.zeros((SORTS, 2 * d, SIDE)),
        }
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}

    def attended(self, ids: np.ndarray):
        """ids: windows x places; what each place sees, itself and those before it in its window, and what led to it."""
        p = self.p
        x = p["e"].take(ids.ravel(), 0).reshape(*ids.shape, WIDTH) + p["at"][: ids.shape[1]]
        q, k, v = x @ p["q"], x @ p["k"], x @ p["v"]
        a = np.matmul(q * np.float32(WIDTH**-0.5), k.transpose(0, 2, 1))
        np.minimum(a, 60, out=a)
        np.exp(a, out=a)
        a *= np.tri(ids.shape[1], dtype=np.float32)
        a /= a.sum(2, keepdims=True)
        return np.concatenate([x, np.matmul(a, v)], 2), (x, q, k, v, a)

    def bilinear(self) -> np.ndarray:
        """What a place's own state is multiplied by to meet the states of others: queries and keys in one."""
        return (self.p["q"] * np.float32(WIDTH**-0.5)) @ self.p["k"].T

    def attended_at(self, m: np.ndarray, ids: np.ndarray, counts: np.ndarray, column: np.ndarray, block: int, blocks: list | None = None) -> tuple[np.ndarray, ...]:
        """As :meth:`attended`, for the places that something is asked of only: so many of each window, in these columns. Their own states, how they meet others, the means of the
        states that they see, and the sums that these were divided by; what led to it goes to ``blocks``. Windows next to each other should ask as much."""
        p, places = self.p, ids.shape[1]
        nth, begin = _spread(counts), [0, *np.cumsum(counts).tolist()]
        row = np.repeat(np.arange(len(ids)), counts)
        own = p["e"].take(ids.ravel().take(row * places + column), 0)
        own += p["at"].take(column, 0)
        query, y, sums, ones = own @ m, np.empty_like(own), np.empty((len(own), 1), own.dtype), np.ones(places, own.dtype)
        for i in range(0, len(ids), block):
            these, of = slice(i, i + block), slice(begin[i], begin[min(i + block, len(ids))])
            n, most = len(counts[these]), max(1, int(counts[these].max()))
            x = p["e"].take(ids[these], 0)
            x += p["at"][:places]
            slot, asks, at = (row[of] - i) * most + nth[of], np.zeros((n, most, WIDTH), own.dtype), np.zeros(n * most, np.int64)
            asks.reshape(-1, WIDTH)[slot], at[slot] = query[of], column[of]
            a = np.matmul(asks, x.transpose(0, 2, 1))
            np.minimum(a, 60, out=a)
            np.exp(a, out=a)
            a *= _BEFORE[:, :places].take(at, 0).reshape(a.shape)
            sums[of, 0] = (a.reshape(-1, places) @ ones).take(slot)
            y[of] = np.matmul(a, x).reshape(-1, WIDTH).take(slot, 0)
            if blocks is not None:
                blocks.append((these, of, slot, x, asks, a))
        y /= sums
        return own, y, sums

    def seen(self, windows: np.ndarray, asked: np.ndarray, block: int = 128) -> np.ndarray:
        """As :meth:`attended`, for the places where ``asked`` (windows x places) is true, in their order."""
        counts = asked.sum(1)
        # Windows of as many asked places go together, so that rows of no use are few.
        order = np.argsort(counts, kind="stable")
        firsts, many = np.cumsum(counts) - counts, counts[order]
        to = np.repeat(firsts[order], many) + _spread(many)
        own, y, _ = self.attended_at(self.bilinear(), windows[order], many, np.nonzero(asked)[1][to], block)
        out = np.empty((len(to), 2 * WIDTH), np.float32)
        out[to] = np.concatenate([own, y @ self.p["v"]], 1)
        return out

    def gates(self, h: np.ndarray) -> np.ndarray:
        """Mixture weights where h was read."""
        g = np.exp(np.clip(h @ self.p["o"] + self.p["b"], -60, 60))
        return g / (g @ np.ones((g.shape[-1], 1), np.float32))

    def spelt(self, bigrams: Bigrams, h: np.ndarray, before: np.ndarray, target: np.ndarray, depth: np.ndarray, gradient: dict | None = None) -> np.ndarray:
        """Natural logarithms of the targets' probabilities at places whose states are h; with ``gradient`` also adds their negative sum's there, that of h under "h"."""
        p, out, dh = self.p, np.zeros(len(h), h.dtype), np.zeros_like(h) if gradient is not None else None
        # Whether the word ends: it has one id at least.
        at = np.nonzero(depth > 0)[0]
        ends = target[at] == PIECES
        z = bigrams.end[before[at], np.minimum(depth[at], DEEP - 1)] + h[at] @ p["end"]
        z = np.clip(z, -60, 60)
        out[at] = -np.log(1 + np.exp(np.where(ends, -z, z)))
        if gradient is not None:
            dz = (1 / (1 + np.exp(-z)) - ends).astype(h.dtype)
            gradient["end"] = dz @ h[at]
            dh[at] += dz[:, None] * p["end"]
            gradient["sort"], gradient["member"] = np.zeros_like(p["sort"]), np.zeros_like(p["member"])
        at = np.nonzero(target < PIECES)[0]
        if not len(at):
            if gradient is not None:
                gradient["h"] = dh
            return out
        sort, member = np.divmod(target[at], SIDE)
        order = np.argsort(sort, kind="stable")
        at, sort, member = at[order], sort[order], member[order]
        rows, own = np.arange(len(at)), h[at]
        z = bigrams.sort.take(before[at], 0) + np.clip(own @ p["sort"], -20, 20)
        sums = _log_sums(z)
        out[at] += z[rows, sort] - sums
        if gradient is not None:
            dz = np.exp(z - sums[:, None])
            dz[rows, sort] -= 1
            gradient["sort"] = own.T @ dz
            dh[at] += dz @ p["sort"].T
        # Members of one class at a time.
        z = np.empty((len(at), SIDE), h.dtype)
        cuts = [0, *(np.nonzero(np.diff(sort))[0] + 1).tolist(), len(at)]
        for i, j in pairwise(cuts):
            np.matmul(own[i:j], p["member"][sort[i]], out=z[i:j])
        np.clip(z, -20, 20, out=z)
        z += bigrams.member.reshape(-1, SIDE).take(before[at] * SORTS + sort, 0)
        sums = _log_sums(z)
        out[at] += z[rows, member] - sums
        if gradient is not None:
            z -= sums[:, None]
            dz, downs = np.exp(z, out=z), np.empty_like(own)
            dz[rows, member] -= 1
            across, to, turned, weights = own.T, gradient["member"], p["member"].transpose(0, 2, 1), sort[cuts[:-1]].tolist()
            for i, j, c in zip(cuts, cuts[1:], weights, strict=False):
                np.matmul(across[:, i:j], dz[i:j], out=to[c])
                np.matmul(dz[i:j], turned[c], out=downs[i:j])
            dh[at] += downs
        if gradient is not None:
            gradient["h"] = dh
        return out

    def gradient(self, bigrams: Bigrams, ids: np.ndarray, share: np.ndarray, mask: np.ndarray, target: np.ndarray, depth: np.ndarray):
        """Of the negative log probability a word. share: what each component gives the word that begins at a place where mask is true; target: the id to spell at a place, or -1."""
        asked = mask | (target >= 0)
        return self.gradient_at(bigrams, ids, asked.sum(1), np.nonzero(asked)[1], share[asked], mask[asked], target[asked], depth[asked])

    def gradient_at(self, bigrams: Bigrams, ids: np.ndarray, counts: np.ndarray, column: np.ndarray, share: np.ndarray, mask: np.ndarray, target: np.ndarray, depth: np.ndarray, block: int = 32):
        """As :meth:`gradient`, from the places that something is asked of only, window by window: how many there are in each, and their columns, shares and so on.
        Keys and values are the states themselves: the layer's matrices are multiplied on the side of the few that ask."""
        p, m, v, blocks = self.p, self.bilinear(), self.p["v"], []
        own, y, sums = self.attended_at(m, ids, counts, column, block, blocks)
        flat_ids, places = ids.ravel(), ids.shape[1]
        place = np.repeat(np.arange(len(ids)) * places, counts) + column
        h = np.concatenate([own, y @ v], 1)
        begins = h[mask]
        g = self.gates(begins)
        one = g * share[mask]
        total = one.sum(1) + 1e-30
        n = np.float32(max(1, len(begins)))
        loss = -np.log(total).sum() / n
        dz = (g - one / total[:, None]) / n
        out = {"o": begins.T @ dz, "b": dz.sum(0)}
        dh = np.zeros_like(h)
        dh[mask] = dz @ p["o"].T
        spelt = np.nonzero(target >= 0)[0]
        more: dict = {}
        loss -= self.spelt(bigrams, h[spelt], flat_ids[place[spelt]], target[spelt], depth[spelt], more).sum() / n
        dh[spelt] += more.pop("h") / n
        out |= {name: d / n for name, d in more.items()}
        out["v"] = y.T @ dh[:, WIDTH:]
        down = dh[:, WIDTH:] @ v.T
        down /= sums
        level, dx, asks = (down * y) @ np.ones((WIDTH, 1), y.dtype), np.empty((*ids.shape, WIDTH), y.dtype), np.empty_like(own)
        for these, of, slot, x, queries, a in blocks:
            downs, levels = np.zeros_like(queries), np.zeros((*queries.shape[:2], 1), y.dtype)
            downs.reshape(-1, WIDTH)[slot], levels.reshape(-1, 1)[slot] = down[of], level[of]
            ds = np.matmul(downs, x.transpose(0, 2, 1))
            ds -= levels
            ds *= a
            asks[of] = np.matmul(ds, x).reshape(-1, WIDTH).take(slot, 0)
            np.matmul(a.transpose(0, 2, 1), downs, out=dx[these])
            dx[these] += np.matmul(ds.transpose(0, 2, 1), queries)
        met = own.T @ asks * np.float32(WIDTH**-0.5)
        out["q"], out["k"] = met @ p["k"], met.T @ p["q"]
        dx.reshape(-1, WIDTH)[place] += dh[:, :WIDTH] + asks @ m.T
        order = np.argsort(flat_ids.astype(np.int16), kind="stable")
        ordered = flat_ids[order]
        firsts = np.nonzero(np.diff(ordered, prepend=-1))[0]
        e, at = np.zeros_like(p["e"]), np.zeros_like(p["at"])
        e[ordered[firsts]] = np.add.reduceat(dx.reshape(-1, WIDTH).take(order, 0), firsts)
        at[:places] = dx.sum(0)
        return loss, out | {"e": e, "at": at}


class Adam:
    """Steps on a layer's parameters."""

    def __init__(self, layer: Layer):
        self.layer, self.t = layer, 0
        self.names, sizes = list(layer.p), [v.size for v in layer.p.values()]
        self.cuts = [0, *np.cumsum(sizes).tolist()]
        # All parameters in one row.
        self.m, self.s, self.g, self.d = np.zeros((4, self.cuts[-1]), np.float32)

    def step(self, gradient: dict, rate: float) -> None:
        self.t += 1
        for k, (i, j) in zip(self.names, pairwise(self.cuts), strict=True):
            self.g[i:j] = gradient[k].ravel()
        # Pieces that a core's cache holds.
        for i in range(0, self.cuts[-1], 1 << 14):
            m, s, g, d = (v[i : i + (1 << 14)] for v in (self.m, self.s, self.g, self.d))
            m *= 0.9
            np.multiply(g, 0.1, out=d)
            m += d
            s *= 0.99
            g *= g
            g *= 0.01
            s += g
            np.multiply(s, 1 / (1 - 0.99**self.t), out=g)
            np.sqrt(g, out=g)
            g += 1e-8
            np.divide(m, g, out=d)
            d *= rate / (1 - 0.9**self.t)
        for k, (i, j) in zip(self.names, pairwise(self.cuts), strict=True):
            self.layer.p[k] -= self.d[i:j].reshape(self.layer.p[k].shape)


class Bigrams:
    """What counts of ids and ends say: logarithms of the classes of ids and of their members after an id, and log odds of a word's end."""

    def __init__(self, counts: np.ndarray):
        next_one, ends = counts[:ENDS_AT].reshape(PIECES + 1, PIECES + 1)[:, :PIECES], counts[ENDS_AT:].reshape(PIECES + 1, DEEP, 2)
        seen = next_one.sum(0) + 0.5
        n, kinds_after = next_one.sum(1, keepdims=True), (next_one > 0).sum(1, keepdims=True) + 1
        one = (next_one + kinds_after * (seen / seen.sum())) / (n + kinds_after)
        padded = np.zeros((PIECES + 1, SORTS * SIDE))
        padded[:, :PIECES] = one
        padded = padded.reshape(PIECES + 1, SORTS, SIDE)
        sort = padded.sum(2)
        with np.errstate(divide="ignore"):
            self.sort = np.log(sort).astype(np.float32)
            self.member = np.maximum(np.log(padded / sort[..., None]), -60).astype(np.float32)
        at = ends.sum(0) + 0.5
        p = (ends + 4 * (at / at.sum(1, keepdims=True))) / (ends.sum(2, keepdims=True) + 4)
        self.end = np.log(p[..., 1] / p[..., 0]).astype(np.float32)

    def of(self, before: np.ndarray, target: np.ndarray, depth: np.ndarray) -> np.ndarray:
        """log10 probabilities by the bigrams alone."""
        sort, member = np.divmod(np.minimum(target, PIECES - 1), SIDE)
        ends = self.end[before, np.minimum(depth, DEEP - 1)]
        last = target == PIECES
        log = np.where(last, 0, self.sort[before, sort] + self.member[before, sort, member])
        return (log - np.where(depth > 0, np.logaddexp(0, np.where(last, -ends, ends)), 0)) / LOG10


class Numbered(dict):
    """Numbers words as they are first asked for."""

    def __init__(self):
        super().__init__()
        self.words: list[bytes] = []

    def __missing__(self, word: bytes) -> int:
        self[word] = n = len(self.words)
        self.words.append(word)
        return n


class Model:
    """What is gathered from the corpus, and the layer; picklable, of bounded size."""

    def __init__(self, path: str, words: list[bytes], counts: np.ndarray, total: int, kinds: int, by_class: np.ndarray, class_totals: np.ndarray, bigrams: np.ndarray):
        self.path, self.total, self.kinds = path, total, kinds
        self.place = {w: i for i, w in enumerate(words)}
        self.count, self.by_class = counts, by_class.reshape(len(words), CLASSES)
        self.class_totals = np.maximum(1, class_totals)
        # The last row is for words that the table lacks.
        self.share = np.zeros((len(words) + 1, CLASSES), np.float32)
        self.share[:-1] = np.maximum(self.by_class - DISCOUNT, 0) / self.class_totals
        self.bigrams = Bigrams(bigrams)
        self.layer = Layer(CLASSES + 2)

    def ready(self, most: int = 250_000) -> None:
        """Tables of the words met by the process that scores, forgotten when they hold too many."""
        self.spell, self.most = speller(self.path), most
        self._forget()

    def _forget(self) -> None:
        self.met = Numbered()
        self.flat, self.begin, self.long = np.zeros(1 << 16, np.int16), np.zeros(1 << 12, np.int64), np.zeros(1 << 12, np.int64)
        self.row = np.zeros(1 << 12, np.int64)
        self.used = self.spelled = 0

    @property
    def names(self) -> list[bytes]:
        """The words met, by their numbers."""
        return self.met.words

    def _meet(self) -> None:
        """Spells words that are new, all at once."""
        n, at = self.spelled, self.used
        words = self.names[n:]
        if not words:
            return
        ids = [self.spell(w) for w in words]
        size = np.fromiter(map(len, ids), np.int64, len(ids))
        flat = np.fromiter(chain.from_iterable(ids), np.int64, int(size.sum()))
        begin = np.cumsum(size) - size
        while n + len(words) > len(self.begin):
            self.begin, self.long, self.row = (np.concatenate([v, np.zeros_like(v)]) for v in (self.begin, self.long, self.row))
        while at + len(flat) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[at : at + len(flat)] = flat
        new = slice(n, n + len(words))
        self.begin[new], self.long[new] = at + begin, size
        self.row[new] = [self.place.get(w, len(self.place)) for w in words]
        self.spelled += len(words)
        self.used += len(flat)

    def numbers(self, texts: list[list[bytes]]) -> list[np.ndarray]:
        """Each text's words, and its end, as numbers in the tables."""
        if len(self.met) > self.most:
            self._forget()
        of = self.met.__getitem__
        out = [np.fromiter(map(of, [*t, END]), np.int64, len(t) + 1) for t in texts]
        self._meet()
        return out

    def laid(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All subword ids of a text, and the place of each word's first one."""
        size = self.long[numbers]
        first = np.cumsum(size) - size
        return self.flat[np.repeat(self.begin[numbers] - first, size) + np.arange(size.sum())].astype(np.int64), first

    @staticmethod
    def windows(ids: np.ndarray):
        """Windows over what stands before each id, and for each place the window and column that score it."""
        before = np.concatenate([[PIECES], ids[:-1]])
        step = WINDOW - SHOWN_AGAIN
        n = max(1, -(-(len(before) - SHOWN_AGAIN) // step))
        padded = np.full((n - 1) * step + WINDOW, PIECES)
        padded[: len(before)] = before
        w = np.lib.stride_tricks.sliding_window_view(padded, WINDOW)[::step]
        places = np.arange(len(before))
        at = np.clip((places - SHOWN_AGAIN) // step, 0, n - 1)
        return w, at, places - at * step

    def strung(self, numbers: list[np.ndarray]):
        """Texts one after the other: their words' numbers, which text each word is of, all subword ids, the place of each word's first one, what stands before each id, :meth:`windows`
        of all texts, and the place in them that scores each id."""
        flat, words = np.concatenate(numbers), np.array([*map(len, numbers)])
        ids, first = self.laid(flat)
        starts = first[np.cumsum(words) - words]
        size = np.diff(starts, append=len(ids))
        before = np.empty_like(ids)
        before[1:] = ids[:-1]
        before[starts] = PIECES
        step = WINDOW - SHOWN_AGAIN
        n = np.maximum(1, -(-(size - SHOWN_AGAIN) // step))
        room = (n - 1) * step + WINDOW
        begin, nth = np.cumsum(room) - room, _spread(size)
        padded = np.full(int(room.sum()), PIECES)
        padded[np.repeat(begin, size) + nth] = before
        w = padded[(np.repeat(begin, n) + step * _spread(n))[:, None] + np.arange(WINDOW)]
        at = np.clip((nth - SHOWN_AGAIN) // step, 0, np.repeat(n - 1, size))
        where = (np.repeat(np.cumsum(n) - n, size) + at) * WINDOW + nth - at * step
        return flat, np.repeat(np.arange(len(numbers)), words), ids, first, before, w, where

    def again(self, flat: np.ndarray, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The share that each word has among the words before it in its text, and how often the text holds it."""
        n, at = len(flat), np.arange(len(flat))
        keys = text * len(self.met) + flat
        order = np.argsort(keys, kind="stable")
        ordered = keys[order]
        starts = np.concatenate([[True], ordered[1:] != ordered[:-1]])
        begins = np.nonzero(starts)[0]
        before, times = np.empty(n), np.empty(n)
        before[order] = at - np.maximum.accumulate(np.where(starts, at, 0))
        times[order] = np.repeat(np.diff(begins, append=n), np.diff(begins, append=n))
        words = np.bincount(text)
        return before / (_spread(words) + 1), times

    def spelt_places(self, numbers: np.ndarray, first: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of the chosen words of a text: the places of their ids, how deep in its word each is, and which of the chosen it belongs to."""
        size = self.long[numbers[which]]
        word = np.repeat(np.arange(len(which)), size)
        depth = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        return first[which][word] + depth, depth, word

    def unlisted(self, numbers: np.ndarray) -> np.ndarray:
        """Whether the table lacks each word."""
        return self.row[numbers] == len(self.place)

    def score(self, numbers: list[np.ndarray]) -> tuple[list[float], np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """log10 probabilities of the listed words of each text; of the others, over all texts: the text, the word, the log10 probability without the
        classes' shares, and what a class's (discounted) count adds to it. Windows of all texts go in batches."""
        flat, text, ids, first, before, windows, where = self.strung(numbers)
        alone = np.nonzero(self.unlisted(flat))[0]
        at, depths, words_at = self.spelt_places(flat, first, alone)
        begins, places, befores, targets = where[first], where[at], before[at], ids[at]
        # What words' begins and places to spell see.
        asked = np.zeros(len(windows) * WINDOW, bool)
        asked[begins] = asked[places] = True
        h = self.layer.seen(windows, asked.reshape(-1, WINDOW))
        nth = np.cumsum(asked) - 1
        gates, log = self.layer.gates(h[nth[begins]]), np.empty(len(places))
        h = h[nth[places]]
        for i in range(0, len(places), 1 << 13):
            own = slice(i, i + (1 << 13))
            log[own] = self.layer.spelt(self.bigrams, h[own], befores[own], targets[own], depths[own])
        spelling = np.bincount(words_at, log, len(alone))
        spelling[self.long[flat[alone]] == 1] = END_ALONE * LOG10
        value = gates[:, 1] * self.again(flat, text)[0]
        # Long words' probabilities are below the least number there is, their logarithms are not.
        with np.errstate(divide="ignore"):
            without = np.logaddexp(np.log(gates[alone, 0] + 1e-30) + spelling, np.log(value[alone])) / LOG10
        listed = np.ones(len(flat), bool)
        listed[alone] = False
        known = np.where(listed, np.log10(value + np.einsum("ij,ij->i", gates[:, 2:], self.share[self.row[flat]]) + 1e-300), 0)
        return np.bincount(text, known).tolist(), text[alone], flat[alone], without, gates[alone, 2:] / self.class_totals

    def lesson(self, texts: list[np.ndarray], kinds: np.ndarray) -> tuple[np.ndarray, ...]:
        """Windows of learning texts, how many places of each something is asked of, and of these, in their order: the column, what each component gives the word that begins there (the
        text's own words taken out of the counts), whether one begins, the id to spell if the word is then unknown, or -1, and how deep in its word it is."""
        flat, text, ids, first, before, w, where = self.strung(texts)
        rows = self.row[flat]
        again, times = self.again(flat, text)
        listed = rows < len(self.place)
        own = np.zeros((len(flat), CLASSES), np.float32)
        own[listed] = self.by_class[rows[listed]]
        kind = np.asarray(kinds)[text]
        word = np.arange(len(flat))
        own[word, kind] = np.maximum(0, own[word, kind] - times)
        unknown = np.nonzero((own.sum(1) < 0.5) & (self.long[flat] > 1))[0]
        places, depth, of = self.spelt_places(flat, first, unknown)
        one = np.zeros((len(flat), CLASSES + 2), np.float32)
        one[unknown, 0] = 10.0 ** np.bincount(of, self.bigrams.of(before[places], ids[places], depth), len(unknown))
        one[:, 1] = again
        one[:, 2:] = np.maximum(own - np.float32(DISCOUNT), 0) / self.class_totals
        top = one.max(1, keepdims=True)
        one = np.where(top > 0, one / np.maximum(top, 1e-30), 1)
        # Places of the ids that begin a word or are to be spelt.
        nth = np.full(len(ids), -1)
        nth[first] = nth[places] = 0
        asked = np.nonzero(nth == 0)[0]
        nth[asked] = np.arange(len(asked))
        mask, share = np.zeros(len(asked), bool), np.zeros((len(asked), CLASSES + 2), np.float32)
        mask[nth[first]], share[nth[first]] = True, one
        target, deep = np.full(len(asked), -1), np.zeros(len(asked), np.int64)
        target[nth[places]], deep[nth[places]] = ids[places], depth
        window, column = np.divmod(where[asked], WINDOW)
        return w, np.bincount(window, minlength=len(w)), column, share, mask, target, deep

    def fit(self, lessons, rate: float, least: int = 0, falling: bool = False, batch: int = 128, chunk: int = 4096, seed: int = 11) -> tuple[int, float]:
        """Steps over windows of lessons, a bounded chunk at a time, in a random order; at least so many steps, over the last chunk again. Windows and the last loss."""
        r, adam, seen, loss, held, last = np.random.default_rng(seed), Adam(self.layer), 0, 0.0, [], None

        def go(parts, steps: int) -> float:
            windows, counts, *asked = parts
            begins, loss, order = np.cumsum(counts) - counts, 0.0, []
            for _ in range(steps):
                order = order or np.array_split(r.permutation(len(windows)), -(-len(windows) // batch))
                at = order.pop()
                at = at[np.argsort(counts[at], kind="stable")]
                own = np.repeat(begins[at], counts[at]) + _spread(counts[at])
                loss, g = self.layer.gradient_at(self.bigrams, windows[at], counts[at], *(v[own] for v in asked))
                adam.step(g, rate * (max(0.02, 1 - adam.t / (least + 1)) if falling else 1))
            return float(loss)

        for lesson in lessons:
            held.append(lesson)
            if sum(len(h[0]) for h in held) >= chunk:
                last = [np.concatenate(v) for v in zip(*held, strict=True)]
                held, seen = [], seen + len(last[0])
                loss = go(last, -(-len(last[0]) // batch))
        if held:
            last = [np.concatenate(v) for v in zip(*held, strict=True)]
            seen += len(last[0])
            loss = go(last, -(-len(last[0]) // batch))
        if last is not None and adam.t < least:
            loss = go(last, least - adam.t)
        return seen, loss

    def lessons(self, texts: list[list[bytes]], classes: list[int], some: int = 64, most: int = 1 << 16):
        """Of so many texts at a time, fewer if they are long."""
        begin = words = 0
        for i, text in enumerate(texts):
            if i - begin == some or i > begin and words + len(text) > most:
                yield self.lesson(self.numbers(texts[begin:i]), classes[begin:i])
                begin, words = i, 0
            words += len(text)
        if begin < len(texts):
            yield self.lesson(self.numbers(texts[begin:]), classes[begin:])

    def rest(self) -> None:
        """Lets the tables go."""
        self._forget()
        self.__dict__.pop("spell", None)


def tokens(text: bytes | None) -> list[bytes]:
    """Words of a text in lower case; bytes split at the ASCII white space, and lower() changes A-Z only."""
    return (text or b"").lower().split()


def _counted(batches, most: int = 500_000):
    """Words and their counts by class, from bounded tables that are handed on when full."""
    held: dict[int, Counter] = {}

    def rows():
        for kind, counts in held.items():
            yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.binary()), pa.array([kind] * len(counts), pa.int32()), pa.array(list(counts.values()), pa.int64())], ["word", "class", "n"])
        held.clear()

    for batch in batches:
        for i in range(0, batch.num_rows, 256):
            part = batch.slice(i, 256)
            for text, kind in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                counts = held.setdefault(kind, Counter())
                counts.update(tokens(text))
                counts[END] += 1
            if sum(map(len, held.values())) > most:
                yield from rows()
    yield from rows()


def gathered(learning: DataFrame) -> DataFrame:
    """word, n, n0 .. of every word of learning documents (text, class)."""
    counts = learning.select("text", "class").mapInArrow(tidy(_counted), "word binary, class int, n long")
    return stored(counts.groupBy("word").agg(F.sum("n").alias("n"), *[F.sum(F.when(F.col("class") == c, F.col("n")).otherwise(0)).alias(f"n{c}") for c in range(CLASSES)]))


def _bigram_counts(words: DataFrame, path: str) -> np.ndarray:
    """Of the ids of all distinct words, and of ends by place."""

    def run(batches):
        spell = shared(("speller", path), lambda: speller(path))
        cells: dict[int, int] = {}
        for batch in batches:
            for word in batch.column(0).to_pylist():
                before = PIECES
                for place, i in enumerate(spell(word)):
                    if place:
                        end = ENDS_AT + 2 * (before * DEEP + min(place, DEEP - 1)) + (i == PIECES)
                        cells[end] = cells.get(end, 0) + 1
                    if i != PIECES:
                        cell = before * (PIECES + 1) + i
                        cells[cell] = cells.get(cell, 0) + 1
                    before = i
        if cells:
            yield pa.RecordBatch.from_pydict({"cell": pa.array(list(cells), pa.int64()), "n": pa.array(list(cells.values()), pa.int64())})

    pairs = words.select("word").where("word <> X''").mapInArrow(tidy(run), "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(ENDS_AT + 2 * DEEP * (PIECES + 1), np.float64)
    out[pairs["cell"].to_numpy()] = pairs["n"].to_numpy()
    return out


def _averaged(steps: DataFrame) -> bytes | None:
    """The weighted mean of rows (windows, params), a few at a time, so that no place holds all."""

    def run(batches):
        n, total = 0, None
        for batch in batches:
            for w, p in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                v = np.frombuffer(p, np.float32).astype(np.float64) * w
                n, total = n + w, v if total is None else total + v
        if n:
            yield pa.RecordBatch.from_pydict({"windows": pa.array([n], pa.int64()), "params": pa.array([(total / n).astype(np.float32).tobytes()], pa.binary())})

    rows = steps.count()
    while rows > 1:
        rows = -(-rows // 32)
        steps = stored(steps.repartition(rows).mapInArrow(tidy(run), "windows long, params binary"))
    found = steps.first()
    return found["params"] if found else None


def _flat(p: dict[str, np.ndarray]) -> bytes:
    return b"".join(p[k].astype(np.float32).tobytes() for k in sorted(p))


def _unflat(p: dict[str, np.ndarray], data: bytes) -> dict[str, np.ndarray]:
    out, at, flat = {}, 0, np.frombuffer(data, np.float32)
    for k in sorted(p):
        out[k] = flat[at : at + p[k].size].reshape(p[k].shape).copy()
        at += p[k].size
    return out


def learnt(learning: DataFrame, words: DataFrame, path: str) -> Model:
    """The model of learning documents (doc_id, text, class) and their words' counts."""
    spark = learning.sparkSession
    sums = words.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*"), *[F.coalesce(F.sum(f"n{c}"), F.lit(0)) for c in range(CLASSES)]).first()
    total, n_kinds = sums[:2]
    # The most frequent words by classes of counts a fiftieth apart, so that no task has to sort the candidates of all others.
    step = F.floor(F.log("n") / F.log(F.lit(1.02)))
    least, so_far = None, 0
    for r in sorted(words.groupBy(step.alias("step")).count().collect(), key=lambda r: -r["step"]):  # some 2,000 rows at most
        so_far += r["count"]
        if so_far > TABLE:
            break
        least = r["step"]
    top = words.where(step >= least if least is not None else F.lit(False)).toArrow()
    by_class = np.stack([top[f"n{c}"].to_numpy() for c in range(CLASSES)], 1).astype(np.float32)
    model = Model(path, top["word"].to_pylist(), top["n"].to_numpy(), total, n_kinds, by_class, np.array(sums[2:], np.float64), _bigram_counts(words, path))
    # Documents by a hash, so that no task gathers candidates of all others.
    documents = learning.count()
    at = F.xxhash64("doc_id", "text").bitwiseAND(F.lit((1 << 53) - 1)) / F.lit(float(1 << 53))
    first = learning.where(at < FIRST_DOCS / max(1, documents)).select("doc_id", "text", "class").toArrow().sort_by([("doc_id", "ascending"), ("text", "ascending")])
    model.ready()
    model.fit(model.lessons([tokens(t) for t in first["text"].to_pylist()], first["class"].to_pylist()), 0.02, 400, True)
    model.rest()
    sent = spark.sparkContext.broadcast(model)

    def go_on(batches):
        m = sent.value
        m.layer.p = {k: v.copy() for k, v in begun.items()}
        m.ready()

        def lessons():
            for batch in batches:
                for i in range(0, batch.num_rows, 64):
                    part = batch.slice(i, 64)
                    yield from m.lessons([tokens(t) for t in part.column(0).to_pylist()], part.column(1).to_pylist())

        windows, _ = m.fit(lessons(), 0.004)
        data = _flat(m.layer.p)
        m.layer.p = {k: v.copy() for k, v in begun.items()}
        m.rest()
        if windows:
            yield pa.RecordBatch.from_pydict({"windows": pa.array([windows], pa.int64()), "params": pa.array([data], pa.binary())})

    begun = model.layer.p
    share = max(FIT_SHARE, FIRST_DOCS / max(1, documents))
    learning = learning.where(at < share) if share < 1 else learning
    mean = _averaged(stored(learning.select("text", "class").mapInArrow(tidy(go_on), "windows long, params binary")))
    if mean is not None:
        model.layer.p = _unflat(begun, mean)
    return model


def score(docs: DataFrame, path: str, learn: str = "crc32(cast(cast(doc_id AS string) AS binary)) % 5 <> 1", class_col: str | None = "lang") -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of each whole text."""
    spark = docs.sparkSession
    raw = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("text"), (F.col(class_col).cast("string") if class_col in docs.columns else F.lit("")).alias("kind"))
    raw = raw.withColumn("held_out", ~F.coalesce(F.expr(learn), F.lit(True)))
    learning = raw.where("NOT held_out")
    kinds = [r["kind"] for r in learning.where("kind IS NOT NULL").groupBy("kind").count().orderBy(F.col("count").desc(), "kind").limit(CLASSES - 1).collect()]
    number = F.coalesce(*[F.when(F.col("kind") == k, F.lit(i + 1)) for i, k in enumerate(kinds)], F.lit(0)).cast("int")
    learning = learning.select("doc_id", "text", number.alias("class"))
    words = gathered(learning)
    model = learnt(learning, words, path)
    total, n_kinds = model.total, model.kinds
    sent = spark.sparkContext.broadcast(model)
    schema = "doc_id long, row long, held_out boolean, word binary, n_tokens long, n_known long, base double, score double, value float, " + ", ".join(f"g{c} float" for c in range(CLASSES))
    kinds_of = {"doc_id": pa.int64(), "row": pa.int64(), "held_out": pa.bool_(), "word": pa.binary(), "n_tokens": pa.int64(), "n_known": pa.int64(), "base": pa.float64(), "score": pa.float64(), "value": pa.float32(), **{f"g{c}": pa.float32() for c in range(CLASSES)}}

    def scored(batches):
        """A row for each document with what the table knows, and one for each place of another word: its log10 probability without the classes' shares, and the classes' weights."""
        from pyspark import TaskContext

        m = sent.value
        m.ready()
        known = np.log10((np.append(m.count, 0) + 0.5) / (m.total + 0.5 * (m.kinds + 1)))
        row = TaskContext.get().partitionId() << 40
        for batch in batches:
            for i in range(0, batch.num_rows, 64):
                part = batch.slice(i, 64)
                numbers = m.numbers([tokens(t) for t in part.column(1).to_pylist()])
                values, text, word, value, weights = m.score(numbers)
                listed = [m.row[t][~m.unlisted(t)] for t in numbers]
                whole, rest = len(numbers), len(text)
                after = lambda v: pa.concat_arrays([v, pa.nulls(rest, v.type)])
                before = lambda v: pa.concat_arrays([pa.nulls(whole, pa.float32()), pa.array(v.astype(np.float32))])
                columns = {
                    "doc_id": after(part.column(0)), "row": pa.array(row + np.concatenate([np.arange(whole), text])), "held_out": after(part.column(2)), "word": pa.array([*[None] * whole, *map(m.names.__getitem__, word.tolist())], pa.binary()),
                    "n_tokens": after(pa.array([*map(len, numbers)], pa.int64())), "n_known": after(pa.array([*map(len, listed)], pa.int64())),
                    "base": after(pa.array([float(known[t].sum()) for t in listed], pa.float64())), "score": after(pa.array(values, pa.float64())),
                    "value": before(value), **{f"g{c}": before(weights[:, c]) for c in range(CLASSES)},
                }
                row += len(numbers)
                yield pa.RecordBatch.from_arrays([columns[k].cast(kind) for k, kind in kinds_of.items()], list(kinds_of))
        m.rest()

    parts = stored(raw.select("doc_id", "text", "held_out").mapInArrow(tidy(scored), schema))
    rest = parts.where("word IS NOT NULL").select("row", "word", "value", *[f"g{k}" for k in range(CLASSES)]).join(words, "word", "left")
    c = F.coalesce(F.col("n"), F.lit(0))
    shares, without = F.lit(0.0), F.col("value").cast("double")
    for k in range(CLASSES):
        shares = shares + F.col(f"g{k}") * F.greatest(F.coalesce(F.col(f"n{k}"), F.lit(0)) - F.lit(DISCOUNT), F.lit(0.0))
    base = F.log10((c + 0.5) / F.lit(float(total + 0.5 * (n_kinds + 1))))
    sums = ("n_tokens", "n_known", "base", "score")
    rest = rest.select("row", F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("boolean").alias("held_out"), F.lit(0).cast("long").alias("n_tokens"), F.when(c > 0, 1).otherwise(0).cast("long").alias("n_known"), base.alias("base"), F.when(shares > 0, F.log10(F.pow(F.lit(10.0), without) + shares)).otherwise(without).alias("score"))
    whole = parts.where("word IS NULL").select("row", "doc_id", "held_out", *sums)
    out = whole.unionByName(rest).groupBy("row").agg(F.max("doc_id").alias("doc_id"), F.max("held_out").alias("held_out"), *[F.sum(k).alias(k) for k in sums])
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(total).cast("long").alias("train_tokens"), F.col("base").alias("base_score"), "score")
