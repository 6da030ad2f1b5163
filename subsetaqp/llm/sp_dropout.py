"""SentencePiece BPE encoding with seeded merge-dropout, and lossless decoding.

A text is cut into units between which no piece of the vocabulary reaches, such as a blank after a character. Each unit
is merged by an agenda of candidate pairs, best score first and leftmost among equals, as
SentencePiece BPE does; with dropout, each candidate taken from the agenda is skipped with the probability of the rate.
Which ones are skipped is drawn for every occurrence: gaps between skips follow from a keyed hash of the seed, the
document and the occurrence's place in it. So a word is cut anew wherever it stands, and every run of a seed gives the
same cuts. Units are remembered by their first skips: ids and the number of candidates that lead to them hold for every
occurrence whose next skip comes later. With rate 0 the ids are those of the sentencepiece library.

Characters without a piece, and a literal blank sign (U+2581), are spelled in byte pieces, so decoding gives the
text back exactly, byte for byte.

Defined cases: a null or empty text has no ids and decodes to itself (null to null); a null doc_id draws by its text;
repeated rows agree; very long units are merged like others; columns that clash with the result's are replaced.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Iterator
from itertools import chain, count

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ._base import UnitTable, joined, remembered, slices, tidied

#: Probability of skipping a candidate merge.
RATE = 0.1
#: Units up to this length are merged in arrays and remembered by up to KNOWN skips. They take fewer than _FAR candidates, so longer gaps are drawn in parts.
_SHORT, _LATE, KNOWN, _FAR = 48, 1 << 30, 2, 160
BLANK = "▁"


class DropoutBPE:
    """Units to ids and ids to text for one SentencePiece BPE model."""

    def __init__(self, model_file: str, seed: int = 0, rate: float = RATE):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
        self.seed, self.limit = seed, int(rate * 2**32)
        #: Of 2**32 hashes, those from chance[k - 1] to chance[k] mean a gap of k.
        self.chance = np.array([int(2**32 * (1 - (1 - self.limit / 2**32) ** (k + 1))) for k in range(_FAR)], np.uint64)
        self.score: dict[str, float] = {}
        self.ids: dict[str, int] = {}
        self.bytes: list[int] = [0] * 256
        self.spelled: list[bytes] = []
        for i in range(sp.get_piece_size()):
            p = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.bytes[int(p[3:5], 16)] = i
                self.spelled.append(bytes([int(p[3:5], 16)]))
            elif sp.is_control(i) or sp.is_unknown(i):
                self.spelled.append(b"")
            else:
                self.ids[p], self.score[p] = i, sp.get_score(i)
                self.spelled.append(p.replace(BLANK, " ").encode())
        order = {x: k for k, x in enumerate(sorted(set(self.score.values()), reverse=True))}
        self.rank = {p: order[x] for p, x in self.score.items()}
        self._tables()
        #: [c, d]: some piece has character c before d; where none has, no merge crosses. Characters from 2048 count as joined.
        self.joins = np.zeros((2048, 2048), bool)
        for p in self.ids:
            for c, d in zip(p, p[1:]):
                c, d = self._low(c), self._low(d)
                if c < 2048 and d < 2048:
                    self.joins[c, d] = True
        lead = [x for x in self.spelled]
        self.piece_size = np.array([len(x) for x in lead], np.int64)
        self.piece_start = np.cumsum(self.piece_size) - self.piece_size
        self.piece_bytes = np.frombuffer(b"".join(lead), np.uint8)

    def pieces(self, unit: str, key: int) -> list[int]:
        """ids of one unit under the skips of ``key``."""
        symbols = list(unit)
        n = len(symbols)
        nxt, prev, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        agenda: list[tuple[float, int, int, str]] = []
        score = self.score
        skips = self.skips(key)
        skip, taken = next(skips), -1

        def propose(i: int, j: int) -> None:
            both = symbols[i] + symbols[j]
            if (s := score.get(both)) is not None:
                heapq.heappush(agenda, (-s, i, j, both))

        for i in range(n - 1):
            propose(i, i + 1)
        while agenda:
            _, i, j, both = heapq.heappop(agenda)
            if not (alive[i] and alive[j]) or nxt[i] != j or symbols[i] + symbols[j] != both:
                continue
            taken += 1
            if taken == skip:
                skip = next(skips)
                continue
            symbols[i], alive[j], nxt[i] = both, False, nxt[j]
            if nxt[i] < n:
                prev[nxt[i]] = i
                propose(i, nxt[i])
            if prev[i] >= 0:
                propose(prev[i], i)
        return self._spell([s for s, here in zip(symbols, alive) if here])

    def gaps(self, keys: np.ndarray, number: int) -> np.ndarray:
        """Candidates kept before the skip of this number, for each key; _FAR stands for at least so many."""
        x = keys + np.uint64((number + 1) * int(_K1) % 2**64)
        x = (x ^ x >> np.uint64(30)) * _K2
        x = (x ^ x >> np.uint64(27)) * _K3
        return np.searchsorted(self.chance, (x ^ x >> np.uint64(31)) >> np.uint64(32), "right")

    def skips(self, key: int) -> Iterator[int]:
        """Places of the skips of a key among the candidates; -1 where nothing is ever skipped."""
        if not self.limit:
            yield -1
        at, keys = 0, np.array([key], np.uint64)
        for number in count():
            gap = int(self.gaps(keys, number)[0])
            at += gap
            if gap < _FAR:
                yield at
                at += 1

    @staticmethod
    def _low(c: str) -> int:
        """A character's code; the blank sign takes the place of the blank."""
        return 32 if c == BLANK else ord(c)

    def _tables(self) -> None:
        """Arrays for merging many units in step: symbols by character, and merges by pairs of symbols."""
        self.by_char = np.full(0x110000, -1, np.int32)
        self.rank_of = np.full(len(self.spelled) + 1, _LATE, np.int32)
        pairs: dict[int, int] = {}
        for p, i in self.ids.items():
            self.rank_of[i] = self.rank[p]
            if len(p) == 1:
                self.by_char[ord(p)] = i
            for k in range(1, len(p)):
                if (a := self.ids.get(p[:k])) is not None and (b := self.ids.get(p[k:])) is not None:
                    pairs[a << 20 | b] = i
        self.levels: list[tuple[np.ndarray, np.ndarray, np.uint64]] = []
        keys, values = np.fromiter(pairs, np.int64, len(pairs)), np.fromiter(pairs.values(), np.int32, len(pairs))
        bits = max(8, len(keys).bit_length() + 2)
        while len(keys):
            factor = np.uint64(0x9E3779B97F4A7C15 + 2 * len(self.levels))
            at = (keys.view(np.uint64) * factor >> np.uint64(64 - bits)).astype(np.int64)
            slot, value = np.full(1 << bits, -1, np.int64), np.zeros(1 << bits, np.int32)
            slot[at], value[at] = keys, values
            self.levels.append((slot, value, factor))
            left = slot[at] != keys
            keys, values = keys[left], values[left]
        self.shift = np.uint64(64 - bits)

    def _merged(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The piece that two symbols form, or the number past the last piece; symbols may be -1."""
        key = a.astype(np.int64) << 20 | b
        out = np.full(len(key), len(self.spelled), np.int32)
        for slot, value, factor in self.levels:
            at = key.view(np.uint64) * factor >> self.shift
            hit = slot[at] == key
            out[hit] = value[at[hit]]
        out[(a < 0) | (b < 0)] = len(self.spelled)
        return out

    def many(self, units: list[str], skips: np.ndarray) -> tuple[list[tuple[int, ...]], np.ndarray]:
        """ids of units of at most _SHORT characters, and how many candidates each took, skipping those at the rising places of its row of ``skips``."""
        out: list = [None] * len(units)
        taken = np.zeros(len(units), np.int64)
        short = sorted(range(len(units)), key=lambda i: len(units[i]))
        for k in range(0, len(short), 8_000):
            some = short[k : k + 8_000]
            ids, taken[some] = self._block([units[i] for i in some], skips[some])
            for i, x in zip(some, ids):
                out[i] = x
        return out, taken

    def _block(self, units: list[str], skips: np.ndarray) -> tuple[list[tuple[int, ...]], np.ndarray]:
        """Every round takes one candidate of each agenda."""
        n, wide = len(units), max(map(len, units))
        size = np.fromiter(map(len, units), np.int64, n)
        chars = np.frombuffer("".join(units).encode("utf-32-le", "surrogatepass"), np.uint32)
        row, first = np.repeat(np.arange(n), size), np.cumsum(size) - size
        place = np.arange(len(chars)) - np.repeat(first, size)
        sym = np.full((n, wide + 1), -1, np.int32)
        sym[row, place] = self.by_char[chars]
        strange = np.zeros(n, bool)
        strange[row[self.by_char[chars] < 0]] = True  # has characters for byte pieces, which never merge
        nxt = np.tile(np.arange(1, wide + 2, dtype=np.int16), (n, 1))
        prev = np.tile(np.arange(-1, wide, dtype=np.int16), (n, 1))
        alive = np.zeros((n, wide + 1), bool)
        alive[row, place] = True
        both = np.full((n, wide), len(self.spelled), np.int32)
        both[:, : wide - 1] = self._merged(sym[:, : wide - 1].reshape(-1), sym[:, 1:wide].reshape(-1)).reshape(n, -1)
        rank = self.rank_of[both]
        skips = np.concatenate((skips, np.full((n, 1), _FAR, skips.dtype)), axis=1)
        used, taken = np.zeros(n, np.int64), np.zeros(n, np.int64)
        todo = np.flatnonzero(rank.min(axis=1) < _LATE) if wide > 1 else np.empty(0, np.int64)
        while len(todo):
            own = rank[todo]
            at = own.argmin(axis=1)
            some = own[np.arange(len(todo)), at] < _LATE
            todo, at = todo[some], at[some]
            if not len(todo):
                break
            piece = both[todo, at]
            rank[todo, at] = _LATE
            skipped = skips[todo, used[todo]] == taken[todo]
            taken[todo] += 1
            used[todo[skipped]] += 1
            u, i, piece = todo[~skipped], at[~skipped], piece[~skipped]
            j = nxt[u, i].astype(np.int64)
            after = nxt[u, j]
            sym[u, i], alive[u, j] = piece, False
            rank[u, np.minimum(j, wide - 1)] = _LATE
            nxt[u, i] = after
            inside = after < size[u]
            v, w, x = u[inside], i[inside], after[inside].astype(np.int64)
            prev[v, x] = w
            both[v, w] = self._merged(sym[v, w], sym[v, x])
            rank[v, w] = self.rank_of[both[v, w]]
            back = prev[u, i] >= 0
            v, w = u[back], i[back]
            x = prev[v, w].astype(np.int64)
            both[v, x] = self._merged(sym[v, x], sym[v, w])
            rank[v, x] = self.rank_of[both[v, x]]
        flat = sym[alive].tolist()
        ends = np.cumsum(alive.sum(axis=1)).tolist()
        out = [tuple(flat[a:b]) for a, b in zip([0, *ends], ends)]
        for k in np.flatnonzero(strange).tolist():
            at = np.flatnonzero(alive[k]).tolist()
            out[k] = tuple(chain.from_iterable((s,) if s >= 0 else [self.bytes[b] for b in units[k][i].encode()] for i, s in zip(at, sym[k, at].tolist())))
        return out, taken

    def _spell(self, symbols: list[str]) -> list[int]:
        out: list[int] = []
        for s in symbols:
            if (k := self.ids.get(s)) is not None:
                out.append(k)
            else:
                out.extend(self.bytes[b] for b in s.encode())
        return out

    def decode(self, ids) -> str:
        """The text whose ids these are; the blank put before the first word goes."""
        out = b"".join(map(self.spelled.__getitem__, ids))
        return (out[1:] if out[:1] == b" " else out).decode()


_K1, _K2, _K3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
#: Characters of one array pass.
PASS = 1 << 18


class Encoder:
    """ids of texts under a seed, by array passes. What a worker has learned serves its later tasks.

    A text is cut wherever no piece of the vocabulary has the two characters in a row (so before every blank after a
    character, and mostly between letters and marks). A literal blank sign is a unit of its own, spelled in bytes. The
    table knows units with up to KNOWN first skips by a 64-bit hash and their length, and holds the number of
    candidates before the ids; an occurrence goes from one to the next while its own next skip is among those
    candidates. Occurrences with more skips, and long units, are merged on their own.
    """

    def __init__(self, model_file: str, seed: int, rate: float):
        self.bpe, self.seed = DropoutBPE(model_file, seed, rate), seed
        self._literal = [self.bpe.bytes[b] for b in BLANK.encode()]
        self.table = UnitTable(450_000)

    def _pass(self, texts: list[str], bases: np.ndarray) -> list[np.ndarray]:
        """ids of texts; a blank goes before each, as the library puts it. ``bases`` are keyed hashes of the documents, moved on by a part's place."""
        c = np.frombuffer("".join([" " + t for t in texts]).encode("utf-32-le"), np.uint32)
        edge = np.cumsum([len(t) + 1 for t in texts])
        sign = c == ord(BLANK)
        begin = np.ones(len(c), bool)
        low = np.minimum(c, 2047).astype(np.int64)
        begin[1:] = ~self.bpe.joins.reshape(-1)[low[:-1] << 11 | low[1:]]
        begin[1:][(c[1:] >= 2047) & (c[:-1] != 32) | (c[:-1] >= 2047) & (c[1:] != 32)] = False
        begin[1:][(c[1:] >= 2047) & (c[:-1] == 32)] = False
        begin[1:][(c[:-1] >= 2047) & (c[1:] == 32)] = True
        begin[sign] = True
        begin[1:][sign[:-1]] = True
        begin[edge[:-1]] = True
        start = np.flatnonzero(begin)
        size = np.diff(np.concatenate((start, [len(c)])))
        owner = np.searchsorted(edge, start, "right")
        place = (np.arange(len(c)) - np.repeat(start, size)).astype(np.uint64)
        mixed = (c.astype(np.uint64) + np.uint64(1)) * _K1
        mixed = (mixed ^ mixed >> np.uint64(29)) * (place * _K2 | np.uint64(1))
        keys = np.add.reduceat(mixed ^ mixed >> np.uint64(31), start)
        keys = keys + size.astype(np.uint64) * _K1
        whole = c.tobytes()
        unit = lambda k: whole[4 * start[k] : 4 * (start[k] + size[k])].decode("utf-32-le").replace(" ", BLANK)
        own = bases[owner] + (start - (edge - np.diff(edge, prepend=0))[owner]).astype(np.uint64) * _K3
        own = (own ^ own >> np.uint64(32)) * _K2
        bpe, table = self.bpe, self.table
        table.trim()
        code = np.full(len(start), -1, np.int64)
        going = np.arange(len(start)) if not bpe.limit else np.flatnonzero(size <= _SHORT)
        alone = np.empty(0, np.int64)
        skips = np.empty((len(start), 0), np.int16)
        for depth in range(KNOWN + 1):
            now, held = self._known(keys[going], going, skips, unit, sign[start])
            code[going] = now
            if not bpe.limit:
                break
            at = bpe.gaps(own[going], depth) + (skips[going, -1].astype(np.int64) + 1 if depth else 0)
            more = at < held
            going, at = going[more], at[more]
            if depth == KNOWN:
                alone = going
                break
            skips = np.concatenate((skips, np.full((len(start), 1), _FAR, np.int16)), axis=1)
            skips[going, depth] = at
            keys[going] = (keys[going] ^ (at.astype(np.uint64) + np.uint64(1)) * _K3) * _K1 + np.uint64(depth + 1)
        long = np.flatnonzero(size > _SHORT) if bpe.limit else np.empty(0, np.int64)
        code[alone] = -1
        rest: list = self._own([unit(k) for k in alone.tolist()], own[alone])
        rest += [bpe.pieces(unit(k), int(own[k])) for k in long.tolist()]
        lone = np.concatenate((alone, long))
        order = np.argsort(lone)
        n = np.zeros(len(start), np.int64)
        known = code >= 0
        at = code[known]
        table.seen += np.bincount(at, minlength=len(table.seen))
        n[known] = table.sizes[at] - 1
        n[lone] = np.fromiter(map(len, rest), np.int64, len(rest))
        out = np.empty(int(n.sum()), np.int32)
        mine = np.repeat(known, n)
        out[mine] = joined(table.flat, table.starts[at] + 1, n[known])
        out[~mine] = np.fromiter(chain.from_iterable(rest[k] for k in order.tolist()), np.int32)
        upto = np.concatenate(([0], np.cumsum(n)))[np.searchsorted(start, edge)]
        return np.split(out, upto[:-1])

    def _known(self, keys: np.ndarray, which: np.ndarray, skips: np.ndarray, unit, sign: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Numbers in the table of units under their first skips, and how many candidates each takes; new ones are merged."""
        code = self.table.find(keys)
        new = np.flatnonzero(code < 0)
        if len(new):
            fresh, at = np.unique(keys[new], return_index=True)
            at = which[new[at]]
            ids: list = [None] * len(at)
            plain = ~sign[at]
            short = [k for k, i in enumerate(at.tolist()) if plain[k]]
            units = [unit(i) for i in at[plain].tolist()]
            size = np.fromiter(map(len, units), np.int64, len(units))
            few = np.flatnonzero(size <= _SHORT).tolist()
            made, taken = self.bpe.many([units[k] for k in few], skips[at[plain][few]])
            for k, x, n in zip(few, made, taken.tolist()):
                ids[short[k]] = (n, *x)
            for k in np.flatnonzero(size > _SHORT).tolist():
                ids[short[k]] = (0, *self.bpe.pieces(units[k], 0))
            self.table.add(fresh, [(0, *self._literal) if x is None else x for x in ids])
            code = self.table.find(keys)
        return code, self.table.flat[self.table.starts[code]]

    def _own(self, units: list[str], keys: np.ndarray) -> list[tuple[int, ...]]:
        """ids of short units, each under all skips of its key."""
        if not units:
            return []
        most = 3 * max(map(len, units))
        rows, at = [], np.zeros(len(units), np.int64)
        while int(at.min()) < most:
            at = at + self.bpe.gaps(keys, len(rows))
            rows.append(np.minimum(at, _FAR).astype(np.int16))
            at = at + 1
        return self.bpe.many(units, np.stack(rows, axis=1))[0]

    def encode(self, ids: list[int | None], texts: list[str]) -> list[np.ndarray]:
        """ids of each text; an empty text has none."""
        bases = [xxhash.xxh3_64_intdigest(f"{self.seed}:{i}" if i is not None else f"{self.seed}::{t}") for i, t in zip(ids, texts)]
        return self._passes(np.array(bases, np.uint64), texts)

    def _passes(self, own: np.ndarray, texts: list[str], parts: bool = False) -> list[np.ndarray]:
        if not parts and any(len(t) > 2 * PASS for t in texts):
            cut = [_parts(t) for t in texts]
            moved = [i + np.array([at for at, _ in x], np.uint64) * _K3 for i, x in zip(own, cut)]
            flat = self._passes(np.concatenate(moved), [t for x in cut for _, t in x], True)
            ends = np.cumsum(list(map(len, cut)))
            return [np.concatenate(flat[e - len(x) : e]) for e, x in zip(ends.tolist(), cut)]
        out = [np.empty(0, np.int32)] * len(texts)
        held: list[int] = []
        size = 0
        for k, t in enumerate(texts):
            if t:
                held.append(k)
                size += len(t)
            if held and (size > PASS or k + 1 == len(texts)):
                for j, x in zip(held, self._pass([texts[j] for j in held], own[held])):
                    out[j] = x
                held, size = [], 0
        return out

    def decode(self, ids: np.ndarray) -> bytes:
        """The bytes whose ids these are."""
        bpe = self.bpe
        return joined(bpe.piece_bytes, bpe.piece_start[ids], bpe.piece_size[ids]).tobytes()[1:]


def _parts(text: str) -> list[tuple[int, str]]:
    """(place, text) of a long text cut at blanks after a character, each left out as the one that goes before every part stands for it."""
    out, at = [], 0
    while len(text) - at > 2 * PASS and (m := _BLANK.search(text, at + PASS)):
        out.append((at, text[at : m.start() + 1]))
        at = m.end()
    return [*out, (at, text[at:])]


_BLANK = re.compile("[^ ] (?=.)", re.S)


@remembered(1)
def shared_encoder(model_file: str, seed: int, rate: float) -> Encoder:
    return Encoder(model_file, seed, rate)


def encode(docs: DataFrame, model_file: str, keep: list[str], seed: int = 0, rate: float = RATE) -> DataFrame:
    """Columns ``keep`` of docs (doc_id, text) with token_ids, n_tokens and lossless (decoding gives the text back)."""
    new = {"token_ids": pa.list_(pa.int32()), "n_tokens": pa.int64(), "lossless": pa.bool_()}
    left = [c for c in keep if c not in new]

    def run(batches):
        encoder = shared_encoder(model_file, seed, rate)
        for whole in batches:
            for batch in slices(whole, 512):
                some = batch["text"].to_pylist()
                lists = encoder.encode(batch["doc_id"].to_pylist(), [t or "" for t in some])
                lossless = [not t or encoder.decode(x) == t.encode() for x, t in zip(lists, some)]
                ids = [None if t is None else x for x, t in zip(lists, some)]
                size = np.array([0 if x is None else len(x) for x in ids])
                flat = np.concatenate([*(x for x in ids if x is not None), np.empty(0, np.int32)]).astype(np.int32)
                ends = pa.array(np.concatenate(([0], np.cumsum(size))).astype(np.int32))
                lists = pa.ListArray.from_arrays(ends, pa.array(flat), mask=pa.array([x is None for x in ids]))
                yield pa.RecordBatch.from_arrays([batch[c] for c in left] + [lists, pa.array(size, pa.int64()), pa.array(lossless)], names=[*left, *new])

    schema = docs.select(*left).schema.add("token_ids", T.ArrayType(T.IntegerType())).add("n_tokens", "long").add("lossless", "boolean")
    return docs.select(*dict.fromkeys([*left, "doc_id", "text"])).mapInArrow(tidied(run), schema)


def decode(encoded: DataFrame, model_file: str, keep: list[str]) -> DataFrame:
    """Columns ``keep`` with the text of token_ids."""
    left = [c for c in keep if c != "text"]

    def run(batches):
        bpe = DropoutBPE(model_file, 0, 0)
        for batch in batches:
            texts = [None if x is None else bpe.decode(x) for x in batch["token_ids"].to_pylist()]
            yield pa.RecordBatch.from_arrays([batch[c] for c in left] + [pa.array(texts, pa.string())], names=[*left, "text"])

    schema = encoded.select(*left).schema.add("text", "string")
    return encoded.select(*dict.fromkeys([*left, "token_ids"])).mapInArrow(run, schema)
