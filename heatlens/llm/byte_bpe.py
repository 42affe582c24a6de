"""Byte-level BPE by a lazily determinised transducer, and its streaming decoder.

The merges are compiled into a trie of token bytes. While a piece of text is read, the
transducer keeps every token that may still be open at the current byte, each with the
token before it; exactly one choice closes at each byte, because neighbouring tokens are
part of the BPE encoding only if the two alone encode to themselves. What a later byte can
still change starts within the longest token's length, so tokens leave after that bounded
lookahead. Sets of choices are the states of a deterministic transducer whose arcs are
made when first walked and forgotten when there are too many.

Defined results: a null or empty text gives no tokens and the hash of no bytes; repeated
rows give repeated results; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib

import numpy as np
from pyspark.sql import DataFrame

from .common import Bounded, Splitter, by_batch, id_text, shared, texts

#: Bytes of continuation that each UTF-8 lead byte asks for: fixed values.
_FOLLOW = [0] * 0xC0 + [1] * 0x20 + [2] * 0x10 + [3] * 0x08 + [0] * 0x08


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class Transducer:
    """Encodes the bytes of one piece of text to token ids."""

    def __init__(self, ranks: dict[bytes, int], most_states: int = 250_000):
        self.ranks, self.most = ranks, most_states
        self.token = {v: k for k, v in ranks.items()}
        self.child: dict[int, int] = {}
        self.ends: dict[int, int] = {}
        self.inner: set[int] = set()
        self.size = {rank: len(word) for word, rank in ranks.items()}
        self.depth = [0]
        for word, rank in ranks.items():
            at = 0
            for b in word:
                self.inner.add(at)
                key = at << 8 | b
                if key not in self.child:
                    self.child[key] = len(self.depth)
                    self.depth.append(self.depth[at] + 1)
                at = self.child[key]
            self.ends[at] = rank
        self._fits: dict[tuple[int, int], bool] = {}
        self._made: dict[int, tuple[int, int]] = {}
        self._forget()

    def _forget(self) -> None:
        self.number: dict[tuple, int] = {}
        self.states: list[tuple] = []
        self.arcs: dict[int, tuple[int, int]] = {}

    def _id(self, state: tuple) -> int:
        if state not in self.number:
            self.number[state] = len(self.states)
            self.states.append(state)
        return self.number[state]

    def merged(self, text: bytes) -> list[bytes]:
        """The merges applied as ranked; quadratic, for the few bytes of one token."""
        parts = [text[i : i + 1] for i in range(len(text))]
        while len(parts) > 1:
            rank, at = min((self.ranks.get(parts[i] + parts[i + 1], 1 << 60), i) for i in range(len(parts) - 1))
            if rank == 1 << 60 or len(parts) == 2:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _halves(self, token: int) -> tuple[int, int]:
        """The two tokens whose merge, as the last one, makes this token; (-1, -1) for a byte, (-2, -2) if none does."""
        if token not in self._made:
            word = self.token[token]
            parts = self.merged(word) if len(word) > 1 else []
            self._made[token] = (-1, -1) if not parts else tuple(self.ranks[p] for p in parts) if len(parts) == 2 else (-2, -2)
        return self._made[token]

    def fits(self, before: int, token: int) -> bool:
        """Whether ``token`` can follow ``before`` (-1: the start) in an encoding.

        It can unless some merge joins the two across their border before the merges
        that build them are done: their halves at the border are undone from the latest
        merge to the first, and no neighbours met on the way may merge at that time.
        """
        key = before, token
        known = self._fits.get(key)
        if known is None:
            if len(self._fits) > 1_000_000:
                self._fits.clear()
            known = self._fits[key] = self._apart(before, token)
        return known

    def _apart(self, left: int, right: int) -> bool:
        if -2 in (self._halves(right)[0], self._halves(left)[0] if left >= 0 else 0):
            return False
        if left < 0:
            return True
        used_left = used_right = 1 << 60  # the ranks of the merges that use up the two at the border
        while True:
            joined = self.ranks.get(self.token[left] + self.token[right])
            if joined is not None and joined < used_left and joined <= used_right:  # of equal merges the left one comes first
                return False
            inner_left, inner_right = self._halves(left)[1], self._halves(right)[0]
            if inner_left < 0 and inner_right < 0:
                return True
            if inner_left >= 0 and (inner_right < 0 or left > right):
                used_left, left = left, inner_left
            else:
                used_right, right = right, inner_right

    def _step(self, state: tuple, b: int) -> tuple[int, tuple]:
        """The token that closes at this byte, and the next state."""
        closed, still = -1, []
        child, ends, inner = self.child, self.ends, self.inner
        for last, node in state:
            down = child.get(node << 8 | b)
            if down is None:
                continue
            if closed < 0:
                token = ends.get(down)
                if token is not None and self.fits(last, token):
                    closed = token
            if down in inner:
                still.append((last, down))
        if closed < 0:
            raise ValueError("the vocabulary lacks single bytes")
        still.append((closed, 0))
        return closed, tuple(still)

    def _back(self, closed: list[int], end: int) -> list[int]:
        """Tokens of the encoding of the first ``end`` bytes, the last first."""
        out = []
        while end:
            out.append(closed[end - 1])
            end -= self.size[closed[end - 1]]
        return out

    def encode(self, piece: bytes, settle: int = 1 << 12) -> list[int]:
        """Ids of one piece; after each ``settle`` bytes the tokens on which all open choices agree leave."""
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        if len(self.states) > self.most:
            self._forget()
        arcs, at = self.arcs, self._id(((-1, 0),))
        out: list[int] = []
        closed: list[int] = []
        for b in piece:
            key = at << 8 | b
            arc = arcs.get(key)
            if arc is None:
                token, state = self._step(self.states[at], b)
                arc = arcs[key] = token, self._id(state)
            closed.append(arc[0])
            at = arc[1]
            if len(closed) >= settle:
                ways = [self._back(closed, len(closed) - self.depth[node])[::-1] for _, node in self.states[at]]
                agreed, least = 0, min(map(len, ways))
                while agreed < least and all(w[agreed] == ways[0][agreed] for w in ways):
                    agreed += 1
                out += ways[0][:agreed]
                del closed[: sum(self.size[t] for t in ways[0][:agreed])]
                settle = max(settle, 2 * len(closed))
                if len(self.states) > self.most:
                    state = self.states[at]
                    self._forget()
                    arcs, at = self.arcs, self._id(state)
        return out + self._back(closed, len(closed))[::-1]


class StreamDecoder:
    """Token ids to text in chunks; bytes of an unfinished character wait for the next chunk."""

    def __init__(self, token: dict[int, bytes]):
        self.token, self.rest = token, b""

    def feed(self, ids: list[int], last: bool = False) -> str:
        data = self.rest + b"".join(map(self.token.__getitem__, ids))
        keep = 0
        for back in range(1, min(4, len(data) + 1)):
            lead = data[-back]
            if lead >= 0xC0:
                keep = back if _FOLLOW[lead] >= back else 0
                break
            if lead < 0x80:
                break
        keep = 0 if last else keep
        self.rest = data[len(data) - keep :]
        return data[: len(data) - keep].decode("utf-8", "replace")


class ByteBpe:
    """Whole texts to ids and back. ``pattern`` splits a text into pieces that are encoded alone."""

    def __init__(self, path: str, pattern: str):
        self.fst = Transducer(read_ranks(path))
        self.split = Splitter(pattern)
        self.ids = Bounded(lambda piece: np.array(self.fst.encode(piece.encode()), "<u4").tobytes(), 1_000_000)

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        return b"".join(map(self.ids.__getitem__, self.split(text)))

    def decode(self, ids: bytes, chunk: int = 4096):
        """Text in chunks of that many ids."""
        stream, whole = StreamDecoder(self.fst.token), np.frombuffer(ids, "<u4").tolist()
        for i in range(0, len(whole), chunk):
            yield stream.feed(whole[i : i + chunk], i + chunk >= len(whole))


def encode(docs: DataFrame, path: str, pattern: str, keep_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of each whole text; with ``keep_ids`` also ids (binary)."""

    def run(batches):
        bpe = shared(("byte_bpe", path, pattern), lambda: ByteBpe(path, pattern))
        for batch in batches:
            n, one, two, kept = [], [], [], []
            for text in texts(batch):
                ids = bpe.encode(text)
                n.append(len(ids) // 4)
                one.append(hashlib.sha256(ids).hexdigest())
                back = hashlib.sha256()
                for part in bpe.decode(ids):
                    back.update(part.encode())
                two.append(back.hexdigest())
                if keep_ids:
                    kept.append(ids)
            out = {"doc_id": batch.column(0), "n_tokens": n, "ids_sha256": one, "decoded_sha256": two}
            yield out | ({"ids": kept} if keep_ids else {})

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary" * keep_ids
    return by_batch(id_text(docs), run, schema)
