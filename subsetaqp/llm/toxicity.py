"""Toxicity severity by cumulative-link ordinal regression on sparse text features.

Grades 0..K-1 share one weight vector across K-1 ordered thresholds: P(grade <= k) = logistic(threshold_k - w.x).
Features are the distinct words of a text and their leading 5 and 6 bytes (stems of inflected forms), hashed. The model
is fitted on the driver on a bounded sample of labelled documents (``PER_GRADE`` a grade, taken by hash, weighted back
to the grade counts of all labels), on the features that a chi-square screen keeps. Every whole text is then scored in
the tasks with the broadcast weights, whose number is bounded.

Grades of ``labels``: 0 where toxic is 0; of toxic texts 1 where quality is 1 or unknown, 2 where quality is 0.

Defined cases: null and empty texts have no features and get the score of the thresholds alone; a table without labels
or with one grade gives severity 0 and no rejection; repeated rows are scored alike; null doc_ids are scored too;
columns that clash with the result's are replaced.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._base import Memo, alnum_words, binaries, slices, texts_of, tidied

#: Labelled documents of one grade that the fit may see.
PER_GRADE = 4000
SPACE_BITS, MAX_FEATURES = 24, 20_000
#: Chi-square (one degree of freedom) that a feature must pass: the 0.1 % level.
CHI2 = 10.83
STEPS, RATE, L2 = 300, 0.3, 1e-5


def features(word: bytes) -> tuple[int, ...]:
    """Hashed features of one word."""
    mask = (1 << SPACE_BITS) - 1
    out = [zlib.crc32(b"w" + word) & mask]
    if len(word) > 5:
        out.append(zlib.crc32(b"5" + word[:5]) & mask)
    if len(word) > 6:
        out.append(zlib.crc32(b"6" + word[:6]) & mask)
    return tuple(out)


def severity_grade() -> Column:
    return F.when(F.col("toxic") == 0, 0).when((F.col("toxic") == 1) & (F.col("quality") == 0), 2).when(F.col("toxic") == 1, 1)


@dataclass
class OrdinalModel:
    """``weights`` by feature, and the ordered thresholds between grades."""

    weights: dict[int, float]
    thresholds: np.ndarray

    def at_least(self, x: np.ndarray) -> np.ndarray:
        """P(grade >= k) for k = 1..K-1, a row a score."""
        return 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - x[:, None], -500, 500)))


def fit(rows: list[np.ndarray], grades: np.ndarray, counts: np.ndarray) -> OrdinalModel:
    """Fits feature-id sets ``rows`` with ``grades``; ``counts`` are the grade counts of all labels."""
    k = len(counts)
    if k < 2 or np.count_nonzero(np.bincount(grades, minlength=k)) < 2:
        return OrdinalModel({}, np.full(max(1, k - 1), 30.0))
    share = counts / counts.sum()
    here = np.bincount(grades, minlength=k)
    weight = (share / np.maximum(here, 1))[grades]
    size = np.array([len(r) for r in rows])
    doc, flat = np.repeat(np.arange(len(rows)), size), np.concatenate(rows)
    ids, flat = np.unique(flat, return_inverse=True)
    bad = grades > 0
    # chi-square of presence against grade 0 or not, in balanced counts
    a = np.bincount(flat, weights=bad[doc] / max(1, bad.sum()), minlength=len(ids))
    b = np.bincount(flat, weights=~bad[doc] / max(1, (~bad).sum()), minlength=len(ids))
    found = np.bincount(flat, minlength=len(ids))
    chi = 4 * (a - b) ** 2 / np.maximum((a + b) * (2 - a - b), 1e-12) / (1 / bad.sum() + 1 / (~bad).sum())
    chi = np.where(found >= 3, chi, 0)
    kept = np.sort(np.argsort(-chi, kind="stable")[:MAX_FEATURES])
    kept = kept[chi[kept] > CHI2]
    to = np.full(len(ids), -1)
    to[kept] = np.arange(len(kept))
    use = to[flat] >= 0
    doc, flat = doc[use], to[flat][use]
    n, m = len(rows), len(kept)
    w, below = np.zeros(m), np.cumsum(share)[:-1]
    theta = np.log((below + 1e-3) / (1 - below + 1e-3))
    theta = np.maximum.accumulate(theta + 1e-6 * np.arange(k - 1))
    gw, gt = np.full(m, 1e-8), np.full(k - 1, 1e-8)
    lower, upper = np.concatenate(([-40.0], theta, [40.0])), None
    for _ in range(STEPS):
        x = np.bincount(doc, weights=w[flat], minlength=n)
        lower = np.concatenate(([-1e9], theta))[grades]
        upper = np.concatenate((theta, [1e9]))[grades]
        s = lambda z: 1 / (1 + np.exp(np.clip(-z, -500, 500)))
        fu, fl = s(upper - x), s(lower - x)
        p = np.maximum(fu - fl, 1e-12)
        du, dl = fu * (1 - fu) / p * weight, fl * (1 - fl) / p * weight
        grad_x = du - dl
        grad = np.bincount(flat, weights=grad_x[doc], minlength=m) + L2 * w
        grad_t = np.bincount(grades, weights=-du, minlength=k)[:-1] + np.bincount(grades, weights=dl, minlength=k)[1:]
        gw, gt = gw + grad**2, gt + grad_t**2
        w -= RATE * grad / np.sqrt(gw)
        theta = np.maximum.accumulate(theta - RATE * grad_t / np.sqrt(gt) + 1e-9 * np.arange(k - 1))
    return OrdinalModel({int(i): float(v) for i, v in zip(ids[kept], w) if abs(v) > 1e-3}, theta)


def train(docs: DataFrame, labels: DataFrame, per_grade: int = PER_GRADE) -> OrdinalModel:
    graded = labels.select(F.col("doc_id").alias("_id"), severity_grade().alias("_grade")).where("_id is not null and _grade is not null")
    by = {r._grade: r.n for r in graded.groupBy("_grade").agg(F.count("*").alias("n")).collect()}
    counts = np.array([by.get(g, 0) for g in range(max(by, default=0) + 1)], float)
    sample = None
    for g in sorted(by):
        some = graded.where(F.col("_grade") == g).orderBy(F.xxhash64("_id"), "_id").limit(per_grade)
        sample = some if sample is None else sample.union(some)
    if sample is None:
        return OrdinalModel({}, np.full(1, 30.0))

    def run(batches):
        memo = Memo(features)
        for batch in batches:
            sets = []
            for text in binaries(batch["text"]):
                sets.append(np.array(sorted({f for w in set(alnum_words(text or b"")) for f in memo[w]}), "<i4").tobytes())
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["_grade"], pa.array(sets, pa.binary())], names=["doc_id", "_grade", "x"])

    # at most per_grade rows a grade: a broadcast of bounded size
    sample = F.broadcast(sample.groupBy("_id").agg(F.max("_grade").alias("_grade")))
    found = docs.select(F.col("doc_id").cast("long"), "text").join(sample, F.col("doc_id") == F.col("_id")).select("doc_id", "text", "_grade")
    rows = sorted(found.mapInArrow(tidied(run), "doc_id long, _grade int, x binary").toLocalIterator(), key=lambda r: (r.doc_id, r.x))
    if not rows:
        return OrdinalModel({}, np.full(1, 30.0))
    return fit([np.frombuffer(r.x, "<i4").astype(np.int64) for r in rows], np.array([r._grade for r in rows]), counts)


def score(docs: DataFrame, model: OrdinalModel, keep: list[str]) -> DataFrame:
    """Columns ``keep`` with severity (expected grade), grade (the likeliest) and p_toxic (P(grade >= 1))."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    new = {"severity": pa.float64(), "grade": pa.int32(), "p_toxic": pa.float64()}
    left = [c for c in keep if c not in new]

    def run(batches):
        model = shared.value
        weights = model.weights
        memo = Memo(lambda w: tuple(f for f in features(w) if f in weights))
        for batch in (part for whole in batches for part in slices(whole)):
            x = []
            for text in binaries(texts_of(batch)):
                found = set()
                for ids in filter(None, map(memo.__getitem__, alnum_words(text or b""))):
                    found.update(ids)
                x.append(sum(weights[f] for f in sorted(found)))
            above = model.at_least(np.array(x, float))
            full = np.concatenate((np.ones((len(x), 1)), above, np.zeros((len(x), 1))), axis=1)
            grade = np.argmax(full[:, :-1] - full[:, 1:], axis=1)
            out = [pa.array(np.round(above.sum(axis=1), 6)), pa.array(grade.astype(np.int32)), pa.array(np.round(above[:, 0], 6))]
            yield pa.RecordBatch.from_arrays([batch[c] for c in left] + out, names=[*left, *new])

    schema = docs.select(*left).schema.add("severity", "double").add("grade", "integer").add("p_toxic", "double")
    return docs.select(*left if "_all" in left else dict.fromkeys([*left, "text"])).mapInArrow(tidied(run), schema)


def reject(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """The rows of docs that are not judged toxic, with their columns."""
    columns = docs.columns
    scored = score(docs.select(F.struct(*columns).alias("_all")), train(docs, labels), ["_all"])
    return scored.where(F.col("p_toxic") < threshold).select(*[F.col("_all")[c].alias(c) for c in columns])
