"""Benchmark decontamination with a generalised suffix automaton over the words of the test items.

Tasks stream each document's words through the automaton, track the longest match that ends at every word, and mark the
words that lie in an occurrence of an item window. A vectorised filter on word bigrams first finds the runs that could
hold a window, so only those runs walk the automaton; a window of ten words has nine consecutive bigrams of the items,
so none is lost.

Items of up to ``SHARD_CHARS`` characters in all make one automaton, which is broadcast. More items are dealt to shards
of about that size, each built by a task and kept as a file. Then only a filter of fixed size is broadcast: flags of the
items' bigrams. Runs that pass it go to the shards that share an anchor with them (the least bigram hash of a window),
and tasks walk them shard by shard, one automaton in memory at a time. What a text's runs hit returns to every row with
that text by its 128-bit digest. Both ways give the same rows.

Defined cases: a null or empty text has no words and no hits; an item without words is no window; an item without an id
has windows that hit but no id to list; rows that repeat an item are one; repeated documents are each judged alone;
extra columns stay untouched (result columns that clash are replaced).
"""

from __future__ import annotations

import hashlib
import pickle
import zlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._base import ALNUM, Memo, alnum_words, binaries, filesystem, slices, texts_of, tidied, work_dir, written

WINDOW = 10
#: Characters of test items in one automaton (about 60 bytes a character); more items make more shards.
SHARD_CHARS = 1_000_000
#: Flags of the filter over item bigrams (a bit each when broadcast), the rows they travel in, and tasks that a shard's runs are dealt to.
FLAG_BITS, CHUNKS, SALTS = 26, 64, 32


class SuffixAutomaton:
    """Generalised suffix automaton of word-id sequences with the windows that end in each state."""

    def __init__(self, items: list[tuple[str | None, list[bytes]]], window: int = WINDOW):
        self.window = window
        self.vocab: dict[bytes, int] = {}
        self.items = [name for name, _ in items]
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        own: list[set[int]] = [set()]  # items with an occurrence ending in the state, before propagation
        short: list[dict[int, set[int]]] = [{}]  # length -> whole items shorter than a window that end here
        bigrams: set[int] = set()
        sequences = []
        for k, (_, words) in enumerate(items):
            ids = [self.vocab.setdefault(w, len(self.vocab)) for w in words]
            sequences.append(ids)
            last = 0
            for c in ids:
                last = self._extend(last, c, own, short)
        self.vsize = max(1, len(self.vocab))
        for k, ids in enumerate(sequences):
            bigrams.update(a * self.vsize + b for a, b in zip(ids, ids[1:]))
            state = 0
            for c in ids:
                state = self.next[state][c]
                own[state].add(k)
            if 0 < len(ids) < window:
                # the state of the whole item; the item itself is the window
                short[state].setdefault(len(ids), set()).add(k)
        order = sorted(range(1, len(self.length)), key=self.length.__getitem__, reverse=True)
        for s in order:
            if self.link[s] > 0:
                own[self.link[s]] |= own[s]
        # the ancestor that stands for the last `window` words, and what ends there
        self.base = [-1] * len(self.length)
        self.short: list[list[tuple[int, set[int]]]] = [[] for _ in self.length]
        for s in reversed(order):
            p = self.link[s]
            if self.length[s] >= window:
                self.base[s] = s if self.length[p] < window else self.base[p]
            self.short[s] = sorted([*self.short[p], *short[s].items()], key=lambda x: x[0]) if short[s] else self.short[p]
        self.own = [frozenset(own[s]) if self.base[s] == s else frozenset() for s in range(len(own))]
        lengths = [min(window, len(x)) for x in sequences if x]
        self.least = min(lengths, default=0)
        self.bigrams = np.array(sorted(bigrams), np.int64)

    def _extend(self, last: int, c: int, own: list, short: list) -> int:
        nxt, link, length = self.next, self.link, self.length

        def clone(p: int, q: int) -> int:
            nxt.append(dict(nxt[q])), link.append(link[q]), length.append(length[p] + 1), own.append(set()), short.append({})
            new = len(nxt) - 1
            link[q] = new
            while p != -1 and nxt[p].get(c) == q:
                nxt[p][c] = new
                p = link[p]
            return new

        q = nxt[last].get(c)
        if q is not None:
            return q if length[q] == length[last] + 1 else clone(last, q)
        nxt.append({}), link.append(0), length.append(length[last] + 1), own.append(set()), short.append({})
        cur, p = len(nxt) - 1, last
        while p != -1 and c not in nxt[p]:
            nxt[p][c] = cur
            p = link[p]
        if p != -1:
            q = nxt[p][c]
            link[cur] = q if length[q] == length[p] + 1 else clone(p, q)
        return cur

    def runs(self, ids: np.ndarray) -> list[tuple[int, int]]:
        """Spans of words that may hold a window."""
        if not self.least or len(ids) < self.least:
            return []
        known = ids >= 0
        if self.least == 1:
            good, add = known, 0
        else:
            pair = np.where(known[:-1] & known[1:], ids[:-1] * self.vsize + ids[1:], -1)
            at = np.searchsorted(self.bigrams, pair)
            good, add = (at < len(self.bigrams)) & (self.bigrams[np.minimum(at, len(self.bigrams) - 1)] == pair), 1
        edge = np.flatnonzero(np.diff(np.concatenate(([0], good.view(np.int8), [0]))))
        return [(int(a), int(b) + add) for a, b in zip(edge[::2], edge[1::2]) if b + add - a >= self.least]

    def hits(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[int]]:
        """Merged [start, end) spans of hit words, and the numbers of the items with occurring windows."""
        ids = np.fromiter(map(self.vocab.get, words, _MINUS), np.int64, len(words))
        spans: list[tuple[int, int]] = []
        found: set[int] = set()
        nxt, link, length, window = self.next, self.link, self.length, self.window
        for a, b in self.runs(ids):
            state = size = 0
            for i, c in enumerate(ids[a:b].tolist(), a + 1):
                while state and c not in nxt[state]:
                    state = link[state]
                    size = length[state]
                if (to := nxt[state].get(c)) is not None:
                    state, size = to, size + 1
                start = i
                if size >= window:
                    start = i - size
                    found |= self.own[self.base[state]]
                for m, which in self.short[state]:
                    if m <= size:
                        found |= which
                        start = min(start, i - m)
                if start < i:
                    while spans and spans[-1][1] >= start:
                        start = min(start, spans.pop()[0])
                    spans.append((start, i))
        return spans, found


class _Minus:
    def __iter__(self):
        return self

    def __next__(self):
        return -1


_MINUS = _Minus()


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def word_places(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Byte offsets of the words' starts and ends."""
    low = np.frombuffer(text.translate(ALNUM), np.uint8) != 32
    edge = np.flatnonzero(np.diff(np.concatenate(([0], low.view(np.int8), [0]))))
    return edge[::2], edge[1::2]


def cut(text: bytes, spans: list[tuple[int, int]]) -> bytes:
    """The text without the words of ``spans`` and what lies between them."""
    starts, ends = word_places(text)
    out, at = [], 0
    for a, b in spans:
        out.append(text[at : starts[a]])
        at = int(ends[b - 1])
    return b"".join([*out, text[at:]])


_NEW = {"n_words": (pa.int64(), "long"), "n_hit": (pa.int64(), "long"), "n_items": (pa.int64(), "long"), "items_sha256": (pa.string(), "string"), "contaminated": (pa.bool_(), "boolean"), "clean_text": (pa.string(), "string")}


def _judged(docs: DataFrame, keep: list[str], with_text: bool, find, more: tuple[str, ...] = ()) -> DataFrame:
    """Columns ``keep`` with the result columns; ``find(words, row)`` gives a text's hit spans and item ids, row holding the columns ``more``."""
    kept = keep if "_all" in keep else list(dict.fromkeys([*keep, "text"]))
    new = {k: t for k, (t, _) in _NEW.items() if with_text or k != "clean_text"}
    left = [c for c in keep if c not in new]

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole)):
            rows = {k: [] for k in new}
            others = zip(*(batch[c].to_pylist() for c in more)) if more else iter(lambda: (), None)
            for text, row in zip(binaries(texts_of(batch)), others):
                words = alnum_words(text or b"")
                spans, names = find(words, row)
                names = sorted(x for x in names if x is not None)
                spans = merged(spans)
                n = sum(b - a for a, b in spans)
                rows["n_words"].append(len(words))
                rows["n_hit"].append(n)
                rows["n_items"].append(len(names))
                rows["items_sha256"].append(hashlib.sha256(",".join(names).encode()).hexdigest())
                rows["contaminated"].append(n > 0)
                if with_text:
                    rows["clean_text"].append(None if text is None else cut(text, spans).decode() if spans else text.decode())
            arrays = [batch[c] for c in left] + [pa.array(rows[k], t) for k, t in new.items()]
            yield pa.RecordBatch.from_arrays(arrays, names=[*left, *new])

    schema = docs.select(*left).schema
    for k in new:
        schema = schema.add(k, _NEW[k][1])
    return docs.select(*kept, *more).mapInArrow(tidied(run), schema)


def scan(docs: DataFrame, benchmark: DataFrame, keep: list[str], with_text: bool = False, window: int = WINDOW, shard_chars: int = SHARD_CHARS) -> DataFrame:
    """Columns ``keep`` of docs with n_words, n_hit, n_items, items_sha256, contaminated and, if asked, ``clean_text``."""
    items = benchmark.select(F.col("item_id").cast("string").alias("i"), F.col("text").cast("string").alias("t")).where("t <> ''").distinct()
    size = items.agg(F.sum(F.length("t"))).first()[0] or 0
    if size > shard_chars:
        return _sharded(docs, items, keep, with_text, window, -(-size // shard_chars))
    rows = sorted(((r.i, alnum_words(r.t.encode())) for r in items.collect()), key=lambda x: (x[0] is None, x))
    shared = docs.sparkSession.sparkContext.broadcast(SuffixAutomaton([x for x in rows if x[1]], window))

    def find(words, _):
        spans, found = shared.value.hits(words)
        return spans, {shared.value.items[k] for k in found}

    return _judged(docs, keep, with_text, find)


# ---------------------------------------------------------------- items beyond one automaton


def _hashes(words: list[bytes], known: Memo) -> np.ndarray:
    return np.fromiter(map(known.__getitem__, words), np.uint64, len(words))


def _bigrams(h: np.ndarray) -> np.ndarray:
    x = (h[:-1] ^ (h[:-1] >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + h[1:]
    return (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)


def _flag(x: np.ndarray) -> np.ndarray:
    return (x >> np.uint64(64 - FLAG_BITS)).astype(np.int64)


def _anchors(h: np.ndarray, m: int) -> np.ndarray:
    """Of every window of m words its least bigram hash (of one word: its own); windows of equal words have equal anchors."""
    if len(h) < m:
        return h[:0]
    return np.unique(h if m == 1 else np.lib.stride_tricks.sliding_window_view(_bigrams(h), m - 1).min(axis=1))


def _word_hash() -> Memo:
    return Memo(xxhash.xxh3_64_intdigest, 1_000_000)


def _flags(items: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Flags of the items' bigrams and of their one-word windows, put together in two steps; their size is fixed."""

    def run(batches):
        known, out = _word_hash(), [np.zeros(1 << FLAG_BITS, bool) for _ in range(2)]
        for batch in batches:
            for text in batch["t"].to_pylist():
                h = _hashes(alnum_words(text.encode()), known)
                out[0][_flag(_bigrams(h) if len(h) > 1 else h[:0])] = True
                out[1][_flag(h if len(h) == 1 else h[:0])] = True
        for kind, flags in enumerate(out):
            for k, part in enumerate(np.split(flags, CHUNKS)):
                if part.any():
                    yield pa.RecordBatch.from_arrays([pa.array([kind]), pa.array([k]), pa.array([zlib.compress(np.packbits(part).tobytes(), 1)], pa.binary())], names=["kind", "chunk", "bits"])

    def either(pdf):
        total = np.zeros((1 << FLAG_BITS) // CHUNKS // 8, np.uint8)
        for x in pdf["bits"]:
            total |= np.frombuffer(zlib.decompress(x), np.uint8)
        return pdf.iloc[:1].assign(bits=zlib.compress(total.tobytes(), 1))

    parts = items.mapInArrow(run, "kind long, chunk long, bits binary").withColumn("part", F.abs(F.hash("bits") % 61))
    met = parts.groupBy("kind", "chunk", "part").applyInPandas(either, parts.schema).groupBy("kind", "chunk").applyInPandas(either, parts.schema)
    out = np.zeros((2, CHUNKS, (1 << FLAG_BITS) // CHUNKS // 8), np.uint8)
    for r in met.toLocalIterator():
        out[r.kind, r.chunk] = np.frombuffer(zlib.decompress(r.bits), np.uint8)
    return out[0].reshape(-1), out[1].reshape(-1)


def _is_set(flags: np.ndarray, x: np.ndarray) -> np.ndarray:
    at = _flag(x)
    return (flags[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool)


def _sharded(docs: DataFrame, items: DataFrame, keep: list[str], with_text: bool, window: int, shards: int) -> DataFrame:
    sc = docs.sparkSession.sparkContext
    items = written(items.withColumn("shard", F.pmod(F.xxhash64("i", "t"), F.lit(shards)).cast("int")), "items")
    path = work_dir(docs.sparkSession, "automata")

    def build(table: pa.Table) -> pa.Table:
        rows = sorted(((i, alnum_words(t.encode())) for i, t in zip(table["i"].to_pylist(), table["t"].to_pylist())), key=lambda x: (x[0] is None, x))
        return pa.table({"shard": table["shard"][:1], "automaton": pa.array([zlib.compress(pickle.dumps(SuffixAutomaton([x for x in rows if x[1]], window)), 1)], pa.binary())})

    items.groupBy("shard").applyInArrow(build, "shard int, automaton binary").write.partitionBy("shard").parquet(path)

    def item_anchors(batches):
        known = _word_hash()
        for batch in batches:
            out = []
            for text, shard in zip(batch["t"].to_pylist(), batch["shard"].to_pylist()):
                h = _hashes(alnum_words(text.encode()), known)
                m = min(window, len(h))
                out += [(m, int(x), shard) for x in _anchors(h, m).view(np.int64)] if m else []
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], t) for k, t in enumerate((pa.int32(), pa.int64(), pa.int32()))], names=["m", "anchor", "shard"])

    anchors = written(items.mapInArrow(item_anchors, "m int, anchor long, shard int").distinct(), "anchors")
    lengths = sorted(r.m for r in anchors.select("m").distinct().collect())
    flags = sc.broadcast(_flags(items))
    body = F.col("_all.text") if "_all" in keep else F.col("text")
    keyed = docs.select(*dict.fromkeys([*keep, *([] if "_all" in keep else ["text"])]), F.md5(body.cast("binary")).alias("_key"))

    def runs(batches):
        known = _word_hash()
        pairs, single = flags.value
        for batch in (part for whole in batches for part in slices(whole)):
            out = []
            for text, key in zip(binaries(texts_of(batch)), batch["_key"].to_pylist()):
                words = alnum_words(text or b"")
                if not words:
                    continue
                h = _hashes(words, known)
                good = _is_set(pairs, _bigrams(h)) if len(h) > 1 else np.zeros(0, bool)
                edge = np.flatnonzero(np.diff(np.concatenate(([0], good.view(np.int8), [0]))))
                spans = [(int(a), int(b) + 1) for a, b in zip(edge[::2], edge[1::2])]
                if 1 in lengths:
                    spans += [(int(i), int(i) + 1) for i in np.flatnonzero(_is_set(single, h))]
                for a, b in spans:
                    own = [(m, x) for m in lengths if m <= b - a and (m > 1 or b - a == 1) for x in _anchors(h[a:b], m).view(np.int64).tolist()]
                    if own:
                        out.append((key, a, b" ".join(words[a:b]), own))
            kind = pa.list_(pa.struct([("m", pa.int32()), ("anchor", pa.int64())]))
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.string()), pa.array([x[1] for x in out], pa.int64()), pa.array([x[2] for x in out], pa.binary()), pa.array([[{"m": m, "anchor": v} for m, v in x[3]] for x in out], kind)], names=["key", "start", "words", "anchors"])

    found = written(keyed.mapInArrow(tidied(runs), "key string, start long, words binary, anchors array<struct<m int, anchor long>>").dropDuplicates(["key", "start"]), "runs")
    to = found.select("key", "start", F.explode("anchors").alias("a")).select("key", "start", "a.m", "a.anchor").join(anchors, ["m", "anchor"]).select("key", "start", "shard").distinct()
    dealt = to.join(found.select("key", "start", "words"), ["key", "start"]).withColumn("salt", F.pmod(F.xxhash64("key", "start"), F.lit(SALTS)))
    dealt = dealt.repartition("shard", "salt").sortWithinPartitions("shard").select("key", "start", "words", "shard")

    def walk(batches):
        import pyarrow.parquet as pq

        now, automaton = None, None
        for batch in batches:
            out = []
            for key, start, words, shard in zip(*(batch[c].to_pylist() for c in ("key", "start", "words", "shard"))):
                if shard != now:
                    store, inner = filesystem(f"{path}/shard={shard}")
                    now, automaton = shard, None  # one at a time
                    automaton = pickle.loads(zlib.decompress(pq.read_table(inner, filesystem=store, columns=["automaton"])["automaton"][0].as_py()))
                spans, which = automaton.hits(words.split(b" "))
                if spans:
                    out.append((key, [[a + start, b + start] for a, b in spans], sorted({automaton.items[k] for k in which} - {None})))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], t) for k, t in enumerate((pa.string(), pa.list_(pa.list_(pa.int64())), pa.list_(pa.string())))], names=["key", "spans", "names"])

    hits = dealt.mapInArrow(tidied(walk), "key string, spans array<array<long>>, names array<string>")
    hits = written(hits.groupBy(F.col("key").alias("_key")).agg(F.flatten(F.collect_list("spans")).alias("_spans"), F.array_distinct(F.flatten(F.collect_list("names"))).alias("_names")), "hits")
    return _judged(keyed.join(hits, "_key", "left"), keep, with_text, lambda _, row: ([tuple(x) for x in row[0] or ()], row[1] or ()), ("_spans", "_names"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, max_coverage: float = 0.5, window: int = WINDOW) -> DataFrame:
    """The columns of docs with every hit span removed; documents with a larger hit share than ``max_coverage`` go.

    A document without words stays as it is.
    """
    columns = docs.columns
    out = scan(docs.select(F.struct(*columns).alias("_all")), benchmark, ["_all"], True, window)
    out = out.where(F.col("n_hit") <= max_coverage * F.greatest(F.col("n_words"), F.lit(1)))
    text = F.when(F.col("contaminated"), F.col("clean_text")).otherwise(F.col("_all.text")).alias("text")
    size = F.when(F.col("contaminated"), F.length("clean_text").cast(docs.schema["n_chars"].dataType if "n_chars" in columns else "long")).otherwise(F.col("_all.n_chars") if "n_chars" in columns else F.lit(None)).alias("n_chars")
    return out.select(*[text if c == "text" else size if c == "n_chars" else F.col("_all")[c].alias(c) for c in columns])
