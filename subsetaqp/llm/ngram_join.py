"""N-gram Jaccard join with token-combination prefixes.

A document is the set of its distinct five-word shingles, here 64-bit hashes. All sets share one global order: rare
shingles first, by an occurrence sketch over all documents (a fixed number of counters), then by hash. Two
sets with Jaccard similarity of at least t share enough shingles that their prefixes have a common signature: a single
rare shingle, or k shingles of one sub-class of the frequent classes. A sub-class with k-combinations lengthens the
prefix by k - 1 of its members, so that the pigeonhole argument still holds. The number of sub-classes grows with the
set's size level, and a set near the next level indexes under both, so partners of different sizes still meet.

Signature groups are never gathered. Their members are compared with the group's smallest document and links are closed
into components; only documents of different components that share a group of three or more are compared further, by
bitmaps in blocks of bounded size. Sizes and parity bitmaps rule out most candidates before any text moves; every
candidate left is verified on the whole texts.

Defined cases: null, empty and white-space texts have n_shingles 0 and are their own component; equal sets link
whatever their number (they meet by a 128-bit set hash, without pairs); rows that share a doc_id are one document for
reachability and keep their own n_shingles; a null doc_id has a null component; an empty table gives no rows; other
columns do not matter.
"""

from __future__ import annotations

import zlib
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._base import binaries, hashed_words, slices, tidied, written
from .components import components

WORDS = 5
#: Similarity as a percentage: 100 * intersection >= PERCENT * union.
PERCENT = 80
#: Counters of the occurrence sketch, and the rows it travels in.
SKETCH_BITS, CHUNKS = 23, 128
#: Below this size level (a power of two) every shingle counts as rare.
LOW_LEVEL = 4
#: Document ids that may be broadcast to pick texts for verification (8 bytes each).
BROADCAST_IDS = 2_000_000

_M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _M2
    x = (x ^ (x >> np.uint64(29))) * _M1
    return x ^ (x >> np.uint64(32))


def shingles(text: bytes | None) -> np.ndarray:
    """Sorted distinct hashes of the five-word shingles; of the whole sequence if it has fewer words."""
    h = hashed_words(text or b"")
    if not len(h):
        return h
    n = min(WORDS, len(h))
    s = h[: len(h) - n + 1] + np.uint64(n)
    for i in range(1, n):
        s = (s ^ (s >> np.uint64(29))) * _M1 + h[i : len(h) - n + 1 + i]
    s = np.sort(_mixed(s))
    return s[np.concatenate(([True], s[1:] != s[:-1]))] if len(s) > 1 else s


def bitmap(h: np.ndarray) -> bytes:
    """Parity bitmap of a set: an element flips the bit it falls on. Two to four bits an element, 512 at least.

    Bitmaps of two sets differ in at most as many bits as the sets differ in elements, and a bitmap folds to half its
    size by an exclusive or of its halves, so sets of different sizes compare.
    """
    size = max(512, 2 << len(h).bit_length())
    odd = np.bincount((h >> np.uint64(20) & np.uint64(size - 1)).astype(np.int64), minlength=size) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def _folded(bits: np.ndarray, width: int) -> np.ndarray:
    while bits.shape[-1] > width:
        half = bits.shape[-1] // 2
        bits = bits[..., :half] ^ bits[..., half:]
    return bits


def _may_differ(a, b):
    """Elements in which linked sets of sizes a and b may differ at most."""
    total = a + b
    return total - 2 * -(-PERCENT * total // (100 + PERCENT))


def possible(n_a: int, a: bytes, n_b: int, b: bytes) -> bool:
    """False only if the sets cannot link."""
    if 100 * min(n_a, n_b) < PERCENT * max(n_a, n_b):
        return False
    x, y = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
    width = min(len(x), len(y))
    return int(np.bitwise_count(_folded(x, width) ^ _folded(y, width)).sum()) <= _may_differ(n_a, n_b)


def linked(a: np.ndarray, b: np.ndarray) -> bool:
    if not len(a) or not len(b):
        return False
    both = np.concatenate((a, b))
    both.sort()
    same = int(np.count_nonzero(both[1:] == both[:-1]))
    return 100 * same >= PERCENT * (len(a) + len(b) - same)


def _slot(h: np.ndarray) -> np.ndarray:
    return (h & np.uint64((1 << SKETCH_BITS) - 1)).astype(np.int64)


def _level(tokens: np.ndarray, classes: np.ndarray, level: int, need: int) -> np.ndarray:
    """Signatures of tokens in global order under one size level; ``need`` tokens must be free of cost."""
    if level < LOW_LEVEL or not classes[min(need, len(classes)) - 1]:
        return tokens[:need]
    parts = np.uint64(1 << (level - 3))
    sub = np.where(classes == 0, 0, 1 + (tokens >> np.uint64(40)) % parts + (classes.astype(np.uint64) << np.uint64(32))).astype(np.int64)
    order = np.argsort(sub, kind="stable")
    first = np.concatenate(([True], sub[order][1:] != sub[order][:-1]))
    start = np.maximum.accumulate(np.where(first, np.arange(len(sub)), 0))
    rank = np.empty(len(sub), np.int64)
    rank[order] = np.arange(len(sub)) - start
    free = np.flatnonzero((classes == 0) | (rank >= classes))
    p = int(free[need - 1]) + 1
    out = [tokens[:p][classes[:p] == 0]]
    members: dict[int, list[int]] = {}
    for i in np.flatnonzero(classes[:p]).tolist():
        members.setdefault(int(sub[i]), []).append(i)
    groups: dict[int, list[tuple[int, ...]]] = {2: [], 3: []}
    for s, own in members.items():
        k = (s >> 32) + 1
        groups[k] += combinations(own, k)
    for k, rows in groups.items():
        if rows:
            at = np.array(rows)
            x = np.full(len(at), level * 8 + k, np.uint64) * _M2
            for i in range(k):
                x = _mixed(x + tokens[at[:, i]])
            out.append(x)
    return np.concatenate(out)


def signatures(h: np.ndarray, table: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """All signatures of one set of shingles; ``table`` has the rank of each sketch counter and the class limits."""
    n = len(h)
    if not n:
        return h
    need = n - (PERCENT * n + 99) // 100 + 1
    ranks = table[0][_slot(h)]
    order = np.argsort(ranks, kind="stable")
    tokens, ranks = h[order], ranks[order]
    classes = (ranks > table[1][0]).astype(np.uint8) + (ranks > table[1][1])
    level = n.bit_length() - 1
    out = _level(tokens, classes, level, need)
    if 100 * n >= PERCENT << (level + 1) and classes[need - 1]:
        out = np.concatenate((out, _level(tokens, classes, level + 1, need)))
    return np.unique(out)


def _count(batches):
    """Per document its size and set hash; after them this task's occurrence counters, in compressed chunks."""
    total = np.zeros(1 << SKETCH_BITS, np.uint32)
    for batch in (part for whole in batches for part in slices(whole)):
        n, hi, lo = [], [], []
        for text in binaries(batch["text"]):
            h = shingles(text)
            digest = xxhash.xxh3_128_intdigest(h.tobytes())
            n.append(len(h)), hi.append((digest >> 64) - (1 << 63)), lo.append((digest & ((1 << 64) - 1)) - (1 << 63))
            # in place: bincount would make two more arrays of all counters, 8 and 4 bytes each
            np.add.at(total, _slot(h), np.uint32(1))
        yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(n, pa.int64()), pa.array(hi, pa.int64()), pa.array(lo, pa.int64()), pa.nulls(len(n), pa.int32()), pa.nulls(len(n), pa.binary())], names=_COUNT)
    if total.any():
        for k, part in enumerate(np.split(total, CHUNKS)):
            one = pa.nulls(1, pa.int64())
            yield pa.RecordBatch.from_arrays([one, one, one, one, pa.array([k], pa.int32()), pa.array([zlib.compress(part.astype(np.int64).tobytes(), 1)], pa.binary())], names=_COUNT)


_COUNT = ["doc_id", "n", "hi", "lo", "chunk", "counts"]


def _summed(pdf):
    total = 0
    for x in pdf["counts"]:
        total = total + np.frombuffer(zlib.decompress(x), np.int64)
    return pdf.iloc[:1].assign(counts=zlib.compress(total.tobytes(), 1))


def _ranks(counted: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The rank (a logarithm of the count) of each counter, from all documents, and the ranks above which a class ends.

    The sums meet in two steps; the result's size is fixed. A counter is never below the true count of its shingles.
    """
    chunks = counted.where("chunk is not null").select("chunk", F.abs(F.hash("counts") % 61).alias("part"), "counts")
    schema = chunks.schema
    met = chunks.groupBy("chunk", "part").applyInPandas(_summed, schema).groupBy("chunk").applyInPandas(_summed, schema)
    total = np.zeros(1 << SKETCH_BITS, np.int64)
    width = len(total) // CHUNKS
    for r in met.toLocalIterator():
        total[r.chunk * width : (r.chunk + 1) * width] = np.frombuffer(zlib.decompress(r.counts), np.int64)
    order = np.minimum(255, 8 * np.log2(total + 1.0)).astype(np.uint8)
    mean = total.mean()
    rare = mean + 6 * mean**0.5 + 16
    return order, np.minimum(255, 8 * np.log2(np.array([rare, 16 * rare]) + 1)).astype(np.uint8)


def _verified(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """The pairs (a, b) that link, checked on the whole texts."""
    pairs = written(pairs, "pairs")
    ids = pairs.select(F.col("a").alias("doc_id")).union(pairs.select(F.col("b").alias("doc_id"))).distinct()
    ids = F.broadcast(ids) if 2 * pairs.count() <= BROADCAST_IDS else ids
    texts = docs.select("doc_id", "text").join(ids, "doc_id", "left_semi")
    both = pairs.join(texts.toDF("a", "text_a"), "a").join(texts.toDF("b", "text_b"), "b").hint("rebalance")

    def check(batches):
        last = None, None
        for batch in (part for whole in batches for part in slices(whole)):
            keep = []
            for a, b, x, y in zip(batch["a"].to_pylist(), batch["b"].to_pylist(), binaries(batch["text_a"]), binaries(batch["text_b"])):
                if last[0] != (b, y):
                    last = (b, y), shingles(y)
                keep.append(linked(shingles(x), last[1]))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch["a"].filter(mask), batch["b"].filter(mask)], names=["a", "b"])

    return both.mapInArrow(tidied(check), "a long, b long")


def join(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id) for every row of docs (doc_id, text)."""
    sc = docs.sparkSession.sparkContext
    docs = docs.select(F.col("doc_id").cast("long"), "text")
    counted = written(docs.mapInArrow(tidied(_count), "doc_id long, n long, hi long, lo long, chunk int, counts binary"), "sets")
    table = sc.broadcast(_ranks(counted))
    sets = counted.where("chunk is null").select("doc_id", "n", "hi", "lo")

    def sign(batches):
        for batch in (part for whole in batches for part in slices(whole)):
            sets = list(map(shingles, binaries(batch["text"])))
            sigs = [signatures(h, table.value).view(np.int64) for h in sets]
            ends = np.cumsum([0, *map(len, sigs)])
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([*sigs, np.empty(0, np.int64)])))
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(list(map(len, sets)), pa.int64()), pa.array(list(map(bitmap, sets)), pa.binary()), lists], names=["doc_id", "n", "bits", "sigs"])

    signed = written(docs.where("doc_id is not null").mapInArrow(tidied(sign), "doc_id long, n long, bits binary, sigs array<long>"), "signatures")
    bits_of = signed.select("doc_id", "n", "bits")
    # equal sets first: one row a set, however many copies
    full = sets.where("n > 0 and doc_id is not null")
    first = full.groupBy("n", "hi", "lo").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last"))
    # a table of its own, so that Spark can split the side with the copies where one set has very many
    first = written(first.where("first < last").drop("last"), "firsts")
    copies = written(full.join(first, ["n", "hi", "lo"]).where("doc_id <> first").select("doc_id", "first").distinct(), "copies")
    # an id with several sets links by each of them, so the first copy of one does not stand for it
    several = full.groupBy("doc_id").agg((F.min("hi") != F.max("hi")).alias("a"), (F.min("lo") != F.max("lo")).alias("b")).where("a or b").select("doc_id")
    sole = written(copies.join(several, "doc_id", "left_anti"), "sole")

    rows = signed.select("doc_id", F.explode("sigs").alias("sig"))
    groups = written(rows.groupBy("sig").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.count("*").alias("members")).where("lo < hi"), "groups")
    pairs = groups.where("members = 2").select("hi", "lo").distinct().select(F.col("hi").alias("a"), F.col("lo").alias("b"))
    # the members of larger groups; a bitmap of their signatures keeps the rest out of the shuffle
    large = groups.where("members > 2")
    flags = sc.broadcast(_flags(large))

    def in_large(batches):
        for batch in batches:
            sig = batch["sigs"]
            flat = sig.flatten().to_numpy(zero_copy_only=False)
            size = np.diff(sig.offsets.to_numpy())
            hit = flags.value[_slot(flat.view(np.uint64) >> np.uint64(17))]
            ids = np.repeat(batch["doc_id"].to_numpy(zero_copy_only=False), size)
            yield pa.RecordBatch.from_arrays([pa.array(ids[hit], pa.int64()), pa.array(flat[hit], pa.int64())], names=["doc_id", "sig"])

    # by the smallest document of each of its groups, a document needs one row for all groups that share it
    members = signed.select("doc_id", "sigs").mapInArrow(tidied(in_large), "doc_id long, sig long").join(large, "sig").select("doc_id", "lo").distinct()
    members = written(members.join(sole, "doc_id", "left_anti"), "members")
    star = members.where("doc_id <> lo").select(F.col("doc_id").alias("a"), F.col("lo").alias("b"))
    pairs = _one_copy(pairs.union(star), sole)
    links = written(_verified(_possible(pairs, bits_of), docs), "links")
    edges = copies.select(F.col("doc_id").alias("u"), F.col("first").alias("v")).union(links.select("a", "b"))
    whole = components(edges)
    more = written(_apart(members, whole, bits_of), "pairs")
    found = written(_verified(more, docs), "links")
    if not found.isEmpty():
        whole = components(edges.union(found.select("a", "b")))
    return sets.join(whole.withColumnRenamed("node", "doc_id"), "doc_id", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"))


def _possible(pairs: DataFrame, bits_of: DataFrame) -> DataFrame:
    """The pairs (a, b) whose bitmaps and sizes let them link."""

    def run(batches):
        for batch in batches:
            keep = [possible(*x) for x in zip(batch["n_a"].to_pylist(), batch["bits_a"].to_pylist(), batch["n_b"].to_pylist(), batch["bits_b"].to_pylist())]
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch["a"].filter(mask), batch["b"].filter(mask)], names=["a", "b"])

    both = pairs.join(bits_of.toDF("a", "n_a", "bits_a"), "a").join(bits_of.toDF("b", "n_b", "bits_b"), "b")
    return both.mapInArrow(run, "a long, b long").distinct()


#: Documents of one block side in the search for links between components: a 32nd of the size class within these limits.
SIDE = (512, 2048)
#: Base of the size classes. Sizes of linked sets are within a factor of 1.25, so linked sets are at most one class apart.
SIZE_BASE = 1.26


def _apart(members: DataFrame, whole: DataFrame, bits_of: DataFrame) -> DataFrame:
    """Pairs of different components that share a group and whose bitmaps let them link.

    The documents of a family are dealt to size classes and large classes are cut into chunks. Two chunks of the same or
    of neighbouring classes meet in a task of bounded size, where only pairs that may link come out; a document does not
    go to a class that holds nothing but its own component.
    """
    own = members.join(whole.withColumnRenamed("node", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
    split = own.groupBy("lo").agg(F.min("component").alias("c0"), F.max("component").alias("c1")).where("c0 < c1").select("lo")
    sized = own.join(split, "lo").join(bits_of.select("doc_id", "n").distinct(), "doc_id")
    sized = written(sized.select("lo", "doc_id", "component", "n", F.floor(F.log(SIZE_BASE, "n")).alias("class")), "families")
    side = F.greatest(F.lit(SIDE[0]), F.least(F.lit(SIDE[1]), F.expr("count(*) div 32")))
    sizes = sized.groupBy("lo", "class").agg(F.ceil(F.count("*") / side).alias("chunks"), F.min("component").alias("c0"), F.max("component").alias("c1"))
    # a family has few classes, so all of them travel with a row
    of_family = sizes.groupBy("lo").agg(F.collect_list(F.struct("class", "chunks", "c0", "c1")).alias("classes"))
    rows = sized.join(of_family, "lo")
    chunks = F.expr("filter(classes, x -> x.class = class)[0].chunks")
    rows = rows.withColumn("chunk", F.shiftleft("class", 32) + F.pmod(F.xxhash64("doc_id"), chunks))
    near = "filter(classes, x -> abs(x.class - class) <= 1 and (x.c0 <> component or x.c1 <> component))"
    rows = rows.withColumn("other", F.explode(F.expr(f"flatten(transform({near}, x -> transform(sequence(0L, x.chunks - 1), k -> shiftleft(x.class, 32) + k)))")))
    rows = rows.select("lo", F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j"), "chunk", "doc_id", "component", "n").join(bits_of, ["doc_id", "n"])

    def compare(table: pa.Table) -> pa.Table:
        cols = {k: table[k].to_numpy() for k in ("i", "j", "chunk", "doc_id", "component", "n")}
        order = np.lexsort((cols["doc_id"], cols["n"]))
        bits = table["bits"].to_pylist()
        widths = np.array([len(b) // 8 for b in bits])[order]
        at = {k: v[order] for k, v in cols.items()}
        a, b = [], []
        for width in np.unique(widths):
            # sets of this width against the same and the next width, folded: sizes within a factor of 1.25
            mine, near = np.flatnonzero(widths == width), np.flatnonzero((widths == width) | (widths == 2 * width))
            matrix = np.stack([_folded(np.frombuffer(bits[order[k]], np.uint64), width) for k in near])
            for k, row in enumerate(mine.tolist()):
                there = near[k + 1 :]
                n = at["n"][row]
                there = there[: np.searchsorted(at["n"][there], 100 * n // PERCENT, "right")]
                there = there[(at["component"][there] != at["component"][row]) & ((at["chunk"][there] != at["chunk"][row]) | (at["i"][there] == at["j"][there]))]
                if len(there):
                    place = np.searchsorted(near, there)
                    far = np.bitwise_count(matrix[place] ^ matrix[k]).sum(axis=1)
                    hit = there[far <= _may_differ(n, at["n"][there])]
                    a.append(at["doc_id"][hit]), b.append(np.full(len(hit), at["doc_id"][row]))
        a, b = (np.concatenate([*x, np.empty(0, np.int64)]).astype(np.int64) for x in (a, b))
        return pa.table({"a": np.maximum(a, b), "b": np.minimum(a, b)})

    return rows.groupBy("lo", "i", "j").applyInArrow(compare, "a long, b long").distinct()


def _flags(groups: DataFrame) -> np.ndarray:
    """A fixed number of flags, set where a signature of the groups falls."""

    def run(batches):
        out = np.zeros(1 << SKETCH_BITS, bool)
        for batch in batches:
            out[_slot(batch["sig"].to_numpy(zero_copy_only=False).view(np.uint64) >> np.uint64(17))] = True
        if out.any():
            for k, part in enumerate(np.split(out, CHUNKS)):
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([zlib.compress(np.packbits(part).tobytes(), 1)], pa.binary())], names=["chunk", "bits"])

    def either(pdf):
        total = np.zeros((1 << SKETCH_BITS) // CHUNKS // 8, np.uint8)
        for x in pdf["bits"]:
            total |= np.frombuffer(zlib.decompress(x), np.uint8)
        return pdf.iloc[:1].assign(bits=zlib.compress(total.tobytes(), 1))

    parts = groups.select("sig").mapInArrow(run, "chunk int, bits binary").withColumn("part", F.abs(F.hash("bits") % 61)).select("chunk", "part", "bits")
    met = parts.groupBy("chunk", "part").applyInPandas(either, parts.schema).groupBy("chunk").applyInPandas(either, parts.schema)
    out = np.zeros((CHUNKS, (1 << SKETCH_BITS) // CHUNKS), bool)
    for r in met.toLocalIterator():
        out[r.chunk] = np.unpackbits(np.frombuffer(zlib.decompress(r.bits), np.uint8)).view(bool)
    return out.reshape(-1)


def _one_copy(pairs: DataFrame, copies: DataFrame) -> DataFrame:
    """The pairs with every document replaced by the first of its copies, each pair once, larger id first."""
    to_a, to_b = copies.toDF("a", "first_a"), copies.toDF("b", "first_b")
    out = pairs.join(to_a, "a", "left").join(to_b, "b", "left").select(F.coalesce("first_a", "a").alias("a"), F.coalesce("first_b", "b").alias("b"))
    return out.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of docs whose doc_id is the smallest of its component; rows without an id stay."""
    found = written(join(docs), "components")
    drop = written(found.where("doc_id <> component_id").select("doc_id").distinct(), "copies")
    drop = F.broadcast(drop) if drop.count() <= BROADCAST_IDS else drop
    return docs.join(drop, "doc_id", "left_anti").select(*docs.columns)
