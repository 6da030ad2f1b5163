"""Adaptive context-mixing range coder for token ids, in independently reset, checksummed blocks.

A block is cut into lanes that are coded in step: at step t every lane codes its token t under one model that all
lanes share and that is updated once the step is over, so a decoder repeats it exactly and numpy codes thousands of
tokens at a time. The model mixes three predictions of the next id: the last id seen after the two ids before
(order 2), after the id before (order 1), and the adaptive frequencies of all ids of the block so far (order 0). The
weights of the mixture are learned for every pair of confidences that the two contexts have. Each lane has a carryless
64-bit range coder that puts out 16-bit words. All arithmetic is on integers.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np

LANES, LANE_TOKENS = 4096, 512
#: Tokens of a full block.
BLOCK = LANES * LANE_TOKENS
#: Order-0 frequencies share 2**_ID_BITS slots, so ids must stay below 2**17.
_HASH_BITS, _MIX_BITS, _ID_BITS = 18, 12, 18
_U = np.uint64
_TOP, _BOTTOM, _LOW32 = _U(1 << 48), _U(1 << 32), _U((1 << 32) - 1)
_S16, _S48, _SCALE = _U(16), _U(48), _U(_MIX_BITS + _ID_BITS)
_LAST = _U((1 << _MIX_BITS + _ID_BITS) - 1)
_HEAD = struct.Struct("<4sIIIIIII")
_MAGIC = b"CMB1"


class _Model:
    def __init__(self, vocab: int, lanes: int, decoding: bool):
        if vocab > 1 << _ID_BITS - 1:
            raise ValueError("ids must be below 131072")
        self.vocab, self.decoding = vocab, decoding
        self.two = np.zeros(1 << _HASH_BITS, np.int32)  # id * 8 + confidence
        self.one = np.zeros(vocab + 1, np.int32)
        self.count = np.ones(vocab, np.int64)
        self.new: list[np.ndarray] = []
        self.n, self.h2, self.h1 = np.full(128, 4, np.int64), np.full(128, 1, np.int64), np.full(128, 1, np.int64)
        self.a = self.b = np.full(lanes, vocab, np.int32)
        self.step = 0
        self._table()

    def _table(self) -> None:
        """Brings the order-0 frequencies and the mixing weights up to date."""
        if self.new:
            self.count += np.bincount(np.concatenate(self.new), minlength=self.vocab) * 32
            self.new = []
        total = np.cumsum(self.count)
        spare = (1 << _ID_BITS) - self.vocab
        self.cum = np.zeros(self.vocab + 1, np.int32)
        self.cum[1:] = total * spare // total[-1] + np.arange(1, self.vocab + 1)
        if self.decoding:
            self.slot = np.repeat(np.arange(self.vocab, dtype=np.int32), np.diff(self.cum))

    def predict(self):
        """Weights of the order-2 and order-1 predictions, lane by lane."""
        self.at = (self.a.view(np.uint32) * _H1 + self.b.view(np.uint32) * _H2 >> _H3).astype(np.intp)
        self.before = self.a.astype(np.intp)
        self.t2, self.t1 = self.two.take(self.at), self.one.take(self.before)
        self.p2, self.p1 = self.t2 >> 3, self.t1 >> 3
        self.state = (((self.t2 & 7) << 4) + ((self.t1 & 7) << 1) + (self.p1 == self.p2)).astype(np.intp)
        if self.step < 64 or self.step % 4 == 0:
            full = (1 << _MIX_BITS) - 3
            self.w2 = (self.h2 * full // self.n + 1).astype(np.int32)
            self.w1 = (self.h1 * full // self.n + 1).astype(np.int32)
            self.w1[1::2] = 0
        return self.w2.take(self.state), self.w1.take(self.state)

    def learn(self, x: np.ndarray) -> None:
        """Takes in the ids of one step; the last lane wins where lanes share a context."""
        hit2, hit1 = self.p2 == x, self.p1 == x
        fresh = x << 3
        for at, table, t, hit in ((self.at, self.two, self.t2, hit2), (self.before, self.one, self.t1, hit1)):
            c = t & 7
            table[at] = np.where(hit, t + (c < 7), np.where(c > 0, t - 1, fresh))
        seen = np.bincount((self.state << 2) + hit2 + ((hit1 & ~hit2) << 1), minlength=512).reshape(128, 4)
        self.n += seen.sum(axis=1)
        self.h2 += seen[:, 1]
        self.h1 += seen[:, 2]
        if self.step % 64 == 0 and self.n.max() > 1 << 20:
            self.n, self.h2, self.h1 = (self.n >> 1) + 2, (self.h2 >> 1) + 1, (self.h1 >> 1) + 1
        self.a, self.b = x, self.a
        self.new.append(x)
        self.step += 1
        if self.step & (self.step - 1) == 0 or self.step % 32 == 0:
            self._table()


_H1, _H2, _H3 = np.uint32(0x9E3779B1), np.uint32(0x85EBCA6B), np.uint32(32 - _HASH_BITS)


def _shape(n: int) -> tuple[int, int]:
    lanes = max(1, min(LANES, n // 128))
    return lanes, -(-n // lanes)


def encode(ids: np.ndarray, vocab: int) -> bytes:
    """One block's bytes."""
    n = len(ids)
    lanes, steps = _shape(n)
    tokens = np.zeros(lanes * steps, np.int32)
    tokens[:n] = ids
    tokens = np.ascontiguousarray(tokens.reshape(lanes, steps).T)
    model = _Model(vocab, lanes, False)
    low, rng = np.zeros(lanes, _U), np.full(lanes, (1 << 64) - 1, _U)
    which, words = [], []
    for x in tokens:
        w2, w1 = model.predict()
        first = model.p2 == x
        miss = np.flatnonzero(~first & (model.p1 != x))
        start, size = np.where(first, 0, w2 << _ID_BITS), np.where(first, w2, w1) << _ID_BITS
        m, taken = x.take(miss), (w2 + w1).take(miss)
        w, c = (1 << _MIX_BITS) - taken, model.cum.take(m)
        start[miss], size[miss] = (taken << _ID_BITS) + w * c, w * (model.cum.take(m + 1) - c)
        r = rng >> _SCALE
        low += r * start.astype(_U)
        rng = r * size.astype(_U)
        at = None
        while True:
            lo, rg = (low, rng) if at is None else (low.take(at), rng.take(at))
            settled = (lo ^ (lo + rg)) < _TOP
            tight = rg < _BOTTOM
            out = np.flatnonzero(settled | tight)
            if not len(out):
                break
            lo, rg = lo.take(out), rg.take(out)
            tight = tight.take(out) & ~settled.take(out)
            if tight.any():
                rg = np.where(tight, (_U(0) - lo) & _LOW32, rg)
            at = out if at is None else at.take(out)
            which.append(at.astype(np.uint16))
            words.append((lo >> _S48).astype(np.uint16))
            low[at], rng[at] = lo << _S16, rg << _S16
        model.learn(x)
    for k in (48, 32, 16, 0):
        which.append(np.arange(lanes, dtype=np.uint16))
        words.append((low >> _U(k)).astype(np.uint16))
    lane, word = np.concatenate(which), np.concatenate(words)
    sizes = np.bincount(lane, minlength=lanes).astype("<u4")
    word = word[np.argsort(lane, kind="stable")].astype("<u2")
    return sizes.tobytes() + word.tobytes()


def decode(data: bytes, n: int, vocab: int) -> np.ndarray:
    lanes, steps = _shape(n)
    sizes = np.frombuffer(data, "<u4", lanes).astype(np.int64)
    word = np.concatenate((np.frombuffer(data, "<u2", offset=4 * lanes), np.zeros(8, np.uint16))).astype(_U)
    at_word = np.cumsum(sizes) - sizes
    code = np.zeros(lanes, _U)
    for _ in range(4):
        code = code << _S16 | word[at_word]
        at_word += 1
    low, rng = np.zeros(lanes, _U), np.full(lanes, (1 << 64) - 1, _U)
    model = _Model(vocab, lanes, True)
    out_tokens = np.empty((steps, lanes), np.int32)
    for t in range(steps):
        w2, w1 = model.predict()
        r = rng >> _SCALE
        target = np.minimum((code - low) // r, _LAST).astype(np.int32)
        end2, taken = w2 << _ID_BITS, w2 + w1
        first, miss = target < end2, np.flatnonzero(target >= taken << _ID_BITS)
        x = np.where(first, model.p2, model.p1)
        start, size = np.where(first, 0, end2), np.where(first, w2, w1) << _ID_BITS
        taken = taken.take(miss)
        w, base = (1 << _MIX_BITS) - taken, taken << _ID_BITS
        s = model.slot.take((target.take(miss) - base).view(np.uint32) // w.view(np.uint32))
        x[miss] = s
        c = model.cum.take(s)
        start[miss], size[miss] = base + w * c, w * (model.cum.take(s + 1) - c)
        out_tokens[t] = x
        low += r * start.astype(_U)
        rng = r * size.astype(_U)
        at = None
        while True:
            lo, rg = (low, rng) if at is None else (low.take(at), rng.take(at))
            settled = (lo ^ (lo + rg)) < _TOP
            tight = rg < _BOTTOM
            out = np.flatnonzero(settled | tight)
            if not len(out):
                break
            lo, rg = lo.take(out), rg.take(out)
            tight = tight.take(out) & ~settled.take(out)
            if tight.any():
                rg = np.where(tight, (_U(0) - lo) & _LOW32, rg)
            at = out if at is None else at.take(out)
            low[at], rng[at] = lo << _S16, rg << _S16
            place = at_word.take(at)
            code[at] = code.take(at) << _S16 | word.take(place)
            at_word[at] = place + 1
        model.learn(x)
    return np.ascontiguousarray(out_tokens.T).reshape(-1)[:n].astype(np.int64)


def pack(ids: np.ndarray, meta: bytes, vocab: int) -> bytes:
    """A whole block: head, meta and code, with checksums of the ids and of the bytes."""
    body = encode(ids, vocab) if len(ids) else b""
    meta = zlib.compress(meta, 1)
    crc = zlib.crc32(ids.astype("<u4").tobytes())
    return _HEAD.pack(_MAGIC, len(ids), vocab, len(meta), len(body), crc, zlib.crc32(meta + body), 0) + meta + body


def unpack(read) -> tuple[np.ndarray, bytes] | None:
    """The next block of ``read(n_bytes)``: its ids and meta; None at the end. Raises ValueError on damage."""
    head = read(_HEAD.size)
    if not head:
        return None
    magic, n, vocab, n_meta, n_body, crc, crc_bytes, _ = _HEAD.unpack(head)
    data = read(n_meta + n_body)
    if magic != _MAGIC or len(data) != n_meta + n_body or zlib.crc32(data) != crc_bytes:
        raise ValueError("damaged block")
    ids = decode(data[n_meta:], n, vocab) if n else np.empty(0, np.int64)
    if zlib.crc32(ids.astype("<u4").tobytes()) != crc:
        raise ValueError("block decodes to other ids")
    return ids, zlib.decompress(data[:n_meta])
