"""Language identification by segmentation-marginalised unigrams over a fixed public piece vocabulary.

Each language has a probability for every piece of the vocabulary. The probability of a word is the sum over all its
segmentations into pieces (forward algorithm); a text's score is the sum of its words' log probabilities and the
language's log share. Piece probabilities are fitted by expectation-maximisation (forward-backward expected counts) on
word counts of a bounded sample of labelled documents, about ``PER_LANG`` a language chosen by hash. Words are runs of
letters, lower-cased, of any length, summed whole; pieces never cross words, so each distinct word is summed once per
task and remembered.

Defined cases: a null text or one without letters is ``und`` with score 0; without any learned language every text is
``und``; null languages teach nothing; repeated rows agree; only the text enters a prediction.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._base import tidied

#: Documents of one language that the fit sees, about.
PER_LANG = 1000
#: Words longer than this are summed in logarithms, as products of that many probabilities could vanish.
LONG_WORD = 24
ROUNDS, SMOOTH = 4, 0.01
LETTERS = re.compile(r"[^\W\d_]+")


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def load_pieces(model_file: str) -> dict[str, int]:
    """Lower-case letter pieces of a SentencePiece vocabulary."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
    every = (sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not sp.is_control(i) and not sp.is_byte(i) and not sp.is_unknown(i))
    fit = [p for p in every if p == p.lower() and (LETTERS.fullmatch(p.lstrip("▁")) or p == "▁")]
    return {p: i for i, p in enumerate(dict.fromkeys(fit))}


def longest(pieces: dict[str, int]) -> int:
    return max(map(len, pieces), default=1)


class Lattice:
    """Piece numbers of all substrings of words of one length: ids[i, l, word] for piece length l + 1 ending before i + 1."""

    def __init__(self, words: list[str], pieces: dict[str, int], wide: int):
        n, none, unknown = len(words[0]), len(pieces), len(pieces) + 1
        wide = min(wide, n)
        self.n, self.wide = n, wide
        ids = np.full((n, wide, len(words)), none, np.int32)
        get = pieces.get
        for i in range(n):
            for k in range(min(wide, i + 1)):
                ids[i, k] = [get(w[i - k : i + 1], none) for w in words]
        ids[:, 0][ids[:, 0] == none] = unknown
        self.ids = ids

    def forward(self, p: np.ndarray) -> list[np.ndarray]:
        """alpha[i]: words x languages, the summed probability of the first i characters."""
        alpha = [np.ones((self.ids.shape[2], p.shape[1]))]
        for i in range(self.n):
            a = alpha[i] * p[self.ids[i, 0]]
            for k in range(1, min(self.wide, i + 1)):
                own = self.ids[i, k]
                some = np.flatnonzero(own < p.shape[0] - 2)
                if len(some):
                    a[some] += alpha[i - k][some] * p[own[some]]
            alpha.append(a)
        return alpha

    def forward_log(self, p: np.ndarray) -> list[np.ndarray]:
        """The logarithms of ``forward``."""
        with np.errstate(divide="ignore"):
            lp = np.log(p)
        alpha = [np.zeros((self.ids.shape[2], p.shape[1]))]
        for i in range(self.n):
            a = alpha[i] + lp[self.ids[i, 0]]
            for k in range(1, min(self.wide, i + 1)):
                own = self.ids[i, k]
                some = np.flatnonzero(own < p.shape[0] - 2)
                if len(some):
                    a[some] = np.logaddexp(a[some], alpha[i - k][some] + lp[own[some]])
            alpha.append(a)
        return alpha

    def log_total(self, p: np.ndarray) -> np.ndarray:
        """Words x languages: the log of the summed probability of all segmentations."""
        if self.n <= LONG_WORD + 1:
            return np.log(np.maximum(self.forward(p)[-1], 1e-300))
        return self.forward_log(p)[-1]

    def expected(self, p: np.ndarray, count: np.ndarray, total: np.ndarray) -> None:
        """Adds the expected piece counts under ``p`` of words that occur ``count`` (words x languages) times."""
        if self.n > LONG_WORD + 1:
            return self._expected_log(p, count, total)
        alpha = self.forward(p)
        z = np.maximum(alpha[-1], 1e-300)
        beta = [np.zeros_like(z) for _ in range(self.n)] + [count / z]
        for i in range(self.n - 1, -1, -1):
            for k in range(min(self.wide, i + 1)):
                own = self.ids[i, k]
                some = np.flatnonzero(own != p.shape[0] - 2)
                if len(some):
                    flow = p[own[some]] * beta[i + 1][some]
                    beta[i - k][some] += flow
                    for c in range(p.shape[1]):
                        total[:, c] += np.bincount(own[some], weights=flow[:, c] * alpha[i - k][some, c], minlength=len(total))


    def _expected_log(self, p: np.ndarray, count: np.ndarray, total: np.ndarray) -> None:
        alpha = self.forward_log(p)
        with np.errstate(divide="ignore"):
            lp = np.log(p)
        beta = [np.full_like(alpha[0], -np.inf) for _ in range(self.n)] + [np.zeros_like(alpha[0])]
        for i in range(self.n - 1, -1, -1):
            for k in range(min(self.wide, i + 1)):
                own = self.ids[i, k]
                some = np.flatnonzero(own != p.shape[0] - 2)
                if len(some):
                    flow = lp[own[some]] + beta[i + 1][some]
                    beta[i - k][some] = np.logaddexp(beta[i - k][some], flow)
                    share = np.exp(flow + alpha[i - k][some] - alpha[-1][some]) * count[some]
                    for c in range(p.shape[1]):
                        total[:, c] += np.bincount(own[some], weights=share[:, c], minlength=len(total))


class Model:
    def __init__(self, langs: list[str], prior: np.ndarray, p: np.ndarray, pieces: dict[str, int]):
        self.langs, self.prior, self.p, self.pieces = langs, prior, p, pieces
        self.wide = longest(pieces)

    def words(self, words: list[str]) -> np.ndarray:
        """Log probabilities, words x languages."""
        out = np.zeros((len(words), len(self.langs)))
        by: dict[int, list[tuple[int, str]]] = {}
        for i, w in enumerate(words):
            by.setdefault(len(w), []).append((i, "▁" + w))
        for own in by.values():
            for at in range(0, len(own), step := max(1, 400_000 // len(own[0][1]))):
                some = own[at : at + step]
                out[[i for i, _ in some]] = Lattice([x for _, x in some], self.pieces, self.wide).log_total(self.p)
        return out


def fit(counts: dict[str, Counter], shares: dict[str, float], pieces: dict[str, int]) -> Model:
    """Expectation-maximisation from word counts by language."""
    langs = sorted(counts)
    words = sorted({w for c in counts.values() for w in c})
    by: dict[int, list[tuple[str, list[int]]]] = {}
    wide = longest(pieces)
    for w in words:
        by.setdefault(len(w), []).append(("▁" + w, [counts[x][w] for x in langs]))
    groups = [(Lattice([x for x, _ in own[k : k + 50_000]], pieces, wide), np.array([r for _, r in own[k : k + 50_000]], float)) for own in by.values() for k in range(0, len(own), 50_000)]
    p = np.full((len(pieces) + 2, len(langs)), 1 / (len(pieces) + 2))
    p[-2] = 0
    for _ in range(ROUNDS):
        total = np.full_like(p, SMOOTH)
        for lattice, count in groups:
            lattice.expected(p, count, total)
        total[-2] = 0
        p = total / total.sum(axis=0)
    prior = np.log(np.array([shares[x] for x in langs]))
    return Model(langs, prior - np.log(np.exp(prior).sum()), p, pieces)


def train(docs: DataFrame, model_file: str, per_lang: int = PER_LANG) -> Model | None:
    """Learns from docs (doc_id, text, lang) that are not held out."""
    known = docs.select("doc_id", "text", "lang").where(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    size = {r.lang: r.n for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not size:
        return None
    share = F.lit(0.0)
    for lang, n in sorted(size.items()):
        share = F.when(F.col("lang") == lang, F.lit(min(1.0, per_lang / n))).otherwise(share)
    chosen = known.where(F.abs(F.xxhash64("doc_id") % 1_000_003) < share * 1_000_003)

    def run(batches):
        for batch in batches:
            found: dict[str, Counter] = {}
            for lang, text in zip(batch["lang"].to_pylist(), batch["text"].to_pylist()):
                found.setdefault(lang, Counter()).update(LETTERS.findall(text.lower()))
            rows = [(x, w, n) for x, c in found.items() for w, n in c.items()]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.string()), pa.array([r[2] for r in rows], pa.int64())], names=["lang", "word", "n"])

    counts: dict[str, Counter] = {x: Counter() for x in size}
    for r in chosen.select("lang", "text").mapInArrow(run, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n")).toLocalIterator():
        counts[r.lang][r.word] = r.n
    return fit(counts, {x: float(n) for x, n in size.items()}, load_pieces(model_file))


def identify(docs: DataFrame, model: Model | None, keep: list[str]) -> DataFrame:
    """Columns ``keep`` with lang_pred and score (the posterior of that language)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    left = [c for c in keep if c not in ("lang_pred", "score")]

    def run(batches):
        model = shared.value
        codes: dict[str, int] = {}
        table = np.empty((0, len(model.langs) if model else 0))
        for batch in batches:
            pred, score = [], []
            if len(codes) > 500_000:
                codes, table = {}, table[:0]
            texts = [LETTERS.findall(t.lower()) if t and model else [] for t in batch["text"].to_pylist()]
            new = []
            for words in texts:
                for w in words:
                    if w not in codes:
                        codes[w] = len(codes)
                        new.append(w)
            if new:
                table = np.concatenate((table, *(model.words(new[k : k + 20_000]) for k in range(0, len(new), 20_000))))
            for words in texts:
                if not words:
                    pred.append("und"), score.append(0.0)
                    continue
                x = table[np.fromiter(map(codes.__getitem__, words), np.int64, len(words))].sum(axis=0) + model.prior
                x = np.exp(x - x.max())
                best = int(np.argmax(x))
                pred.append(model.langs[best]), score.append(round(float(x[best] / x.sum()), 6))
            yield pa.RecordBatch.from_arrays([batch[c] for c in left] + [pa.array(pred, pa.string()), pa.array(score, pa.float64())], names=[*left, "lang_pred", "score"])

    schema = docs.select(*left).schema.add("lang_pred", "string").add("score", "double")
    return docs.select(*dict.fromkeys([*left, "text"])).mapInArrow(tidied(run), schema)
