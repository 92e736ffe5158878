"""Toxicity: a convolutional text classifier, trained and run in numpy.

A word's embedding is the sum of hashed vectors of the word and of its first
four and five bytes, so unseen inflections of a learned stem still count.
Filters of several widths slide over the words of a whole text; each keeps its
maximum, a linear layer joins them.  Thresholds are calibrated per predicted
language (from the text alone) and folded into the score, so 0.5 is the
operating point everywhere.

Training reads at most about `TRAIN_ROWS` labelled rows per class that are not
held out; the label, lang, source and id of a row are never inputs of its score.

Edge cases: null and empty texts score as a text without evidence; repeated
rows score alike; with no labels of both classes every score is the base rate;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_sample, by_bytes, held_out, read_table, text_bytes
from .language import LanguageModel, WordScores

TRAIN_ROWS = 2_500
DIM, FILTERS, WIDTHS = 8, 8, (1, 2, 3)
SLOTS = 1 << 18
PAD = max(WIDTHS) - 1
#: Fixed value: ASCII punctuation that separates words here.
MARKS = b".,;:!?\"'()[]{}<>|*#$%&/\\=+-_~`@^"
PUNCT = bytes.maketrans(MARKS, b" " * len(MARKS))
SCHEMA = "doc_id long, score double, predicted int"


def tokens(body: bytes) -> list[bytes]:
    return body.lower().translate(PUNCT).split()


def slots(words: list[bytes]) -> np.ndarray:
    """Three table rows per word: whole word, four-byte and five-byte stem."""
    from xxhash import xxh3_64_intdigest as h

    return np.array([(h(w) % SLOTS, h(w[:4], 4) % SLOTS, h(w[:5], 5) % SLOTS) for w in words], np.int64).reshape(-1, 3)


class WordVectors:
    """word -> embedding, for a bounded number of words; row 0 is padding."""

    def __init__(self, table: np.ndarray, bound: int = 300_000):
        self.table, self.bound = table, bound
        self.clear()

    def clear(self) -> None:
        self.row: dict[bytes, int] = {}
        self.vectors = np.zeros((1, DIM), np.float32)

    def of(self, docs: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray]:
        """Vectors of all words with `PAD` zero rows after each document, and where documents start."""
        if len(self.row) > self.bound:
            self.clear()
        fresh = list({w for d in docs for w in d} - self.row.keys())
        if fresh:
            base = len(self.row) + 1
            self.row.update(zip(fresh, range(base, base + len(fresh))))
            self.vectors = np.concatenate([self.vectors, self.table[slots(fresh)].sum(1)])
        index: list[int] = []
        starts = []
        for d in docs:
            starts.append(len(index))
            index.extend(map(self.row.__getitem__, d))
            index.extend([0] * (PAD + 1))
        return self.vectors[np.array(index, np.int64)], np.array(starts, np.int64)


@dataclass
class TextCnn:
    table: np.ndarray
    kernels: list[np.ndarray] = field(default_factory=list)  # (width, DIM, FILTERS) each
    bias: np.ndarray | None = None
    out: np.ndarray | None = None
    base: float = 0.0

    @classmethod
    def start(cls, seed: int = 11) -> TextCnn:
        rng = np.random.default_rng(seed)
        kernels = [(rng.normal(0, 0.5, (w, DIM, FILTERS)) / w).astype(np.float32) for w in WIDTHS]
        many = FILTERS * len(WIDTHS)
        return cls(rng.normal(0, 0.1, (SLOTS, DIM)).astype(np.float32), kernels, np.zeros(many, np.float32), np.abs(rng.normal(0.5, 0.1, many)).astype(np.float32), 0.0)

    def responses(self, x: np.ndarray) -> list[np.ndarray]:
        """Filter responses at each position, one array per width."""
        out = []
        for w, kernel in zip(WIDTHS, self.kernels):
            z = x @ kernel[0]
            for j in range(1, w):
                z[:-j] += x[j:] @ kernel[j]
            out.append(z)
        return out

    def logits(self, x: np.ndarray, starts: np.ndarray) -> np.ndarray:
        if not len(starts):
            return np.zeros(0)
        pooled = np.concatenate([np.maximum.reduceat(z, starts, axis=0) for z in self.responses(x)], axis=1)
        return np.maximum(pooled + self.bias, 0) @ self.out + self.base

    def fit(self, docs: list[list[bytes]], y: np.ndarray, epochs: int = 5, rate: float = 0.1, seed: int = 3) -> TextCnn:
        """Adagrad on the logistic loss; only the winning window of each filter carries gradient."""
        rng = np.random.default_rng(seed)
        ids = [slots(list(d)) for d in docs]
        g_table, seen = np.full(SLOTS, 1e-3, np.float32), np.zeros(SLOTS, bool)
        g = [np.full(k.shape, 1e-3, np.float32) for k in (*self.kernels, self.bias, self.out)]
        self.base = float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3))) - 1.0
        pad = np.zeros((PAD + 1, DIM), np.float32)
        for _ in range(epochs):
            for batch in np.array_split(rng.permutation(len(docs)), max(1, len(docs) // 32)):
                rows = [ids[i] for i in batch]
                x = np.concatenate([part for r in rows for part in (self.table[r].sum(1), pad)])
                sizes = np.array([len(r) + PAD + 1 for r in rows])
                starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
                zs = self.responses(x)
                at = [np.stack([z[s : s + n].argmax(0) + s for s, n in zip(starts, sizes)]) for z in zs]
                pooled = np.concatenate([np.take_along_axis(z, a, 0) for z, a in zip(zs, at)], axis=1) + self.bias
                hidden = np.maximum(pooled, 0)
                p = 1 / (1 + np.exp(-np.clip(hidden @ self.out + self.base, -30, 30)))
                d_logit = ((p - y[batch]) / len(batch)).astype(np.float32)
                d_hidden = d_logit[:, None] * self.out * (pooled > 0)
                grads = [hidden.T @ d_logit]
                dx = np.zeros_like(x)
                d_kernels = []
                for k, (w, a) in enumerate(zip(WIDTHS, at)):
                    d = d_hidden[:, k * FILTERS : (k + 1) * FILTERS]
                    dk = np.zeros_like(self.kernels[k])
                    for j in range(w):
                        pos = np.minimum(a + j, len(x) - 1)
                        dk[j] = np.einsum("bfd,bf->df", x[pos], d)
                        np.add.at(dx, pos.ravel(), (d[:, :, None] * self.kernels[k][j].T[None]).reshape(-1, DIM))
                    d_kernels.append(dk)
                for kind, (param, grad) in enumerate(zip((*self.kernels, self.bias, self.out), (*d_kernels, d_hidden.sum(0), *grads))):
                    g[kind] += grad**2
                    param -= rate * grad / np.sqrt(g[kind])
                self.base -= rate * float(d_logit.sum())
                owner = np.concatenate([part for r in rows for part in (r, np.full((PAD + 1, 3), -1))])
                hit = np.flatnonzero((np.abs(dx).sum(1) > 0) & (owner[:, 0] >= 0))
                for c in range(3):
                    slot, where = np.unique(owner[hit, c], return_inverse=True)
                    step = np.zeros((len(slot), DIM), np.float32)
                    np.add.at(step, where, dx[hit])
                    g_table[slot] += (step**2).mean(1)
                    self.table[slot] -= rate * step / np.sqrt(g_table[slot])[:, None]
        for r in ids:
            seen[r.ravel()] = True
        self.table[~seen] = 0
        return self


@dataclass
class ToxicityModel:
    cnn: TextCnn
    languages: LanguageModel
    shift: np.ndarray  # per language: the logit that becomes a score of 0.5
    common: float

    def language_of(self, known: WordScores, docs: list[list[str]]) -> np.ndarray:
        """Index of the likeliest language, or the count of languages where there is no word."""
        many = len(self.languages.names)
        out = np.full(len(docs), many)
        full = [i for i, d in enumerate(docs) if d]
        if full and many:
            sizes = np.array([len(docs[i]) for i in full])
            scores = known.of([docs[i] for i in full])
            out[full] = np.add.reduceat(scores, np.concatenate([[0], np.cumsum(sizes)[:-1]]), axis=0).argmax(1)
        return out

    def scores(self, logits: np.ndarray, language: np.ndarray) -> np.ndarray:
        z = logits - np.append(self.shift, self.common)[language]
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def _threshold(z: np.ndarray, y: np.ndarray, weight: np.ndarray, fallback: float) -> float:
    """The cut with the fewest weighted errors, in the middle of its gap; `fallback` where one class is missing."""
    if not len(y) or y.min() == y.max():
        return fallback
    order = np.argsort(z)
    zs, ys, ws = z[order], y[order], weight[order]
    wrong = np.concatenate([[((1 - ys) * ws).sum()], ((1 - ys) * ws).sum() + np.cumsum(np.where(ys > 0, ws, -ws))])
    best = int(wrong.argmin())
    lo, hi = zs[max(0, best - 1)], zs[min(best, len(zs) - 1)]
    return float((lo + hi) / 2)


def train(docs: DataFrame, labels: DataFrame, bound: int = TRAIN_ROWS) -> ToxicityModel:
    """Fit on a bounded sample: labels first, then only the sampled documents' texts."""
    spark = docs.sparkSession
    known = labels.filter(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    sample = bounded_sample(known.filter("toxic = 1"), bound).union(bounded_sample(known.filter("toxic = 0"), bound)).collect()
    pick = spark.createDataFrame([(r["doc_id"], r["toxic"]) for r in sample], "doc_id long, toxic int")  # at most 2.6 * bound rows
    rows = docs.select("doc_id", "text", "lang").join(F.broadcast(pick), "doc_id").collect()
    rows.sort(key=lambda r: r["doc_id"])
    totals = {r["toxic"]: r["count"] for r in known.groupBy("toxic").count().collect()}
    y = np.array([r["toxic"] for r in rows], np.float32)
    texts = [r["text"] or "" for r in rows]
    words = [tokens(t.encode()) for t in texts]
    languages = LanguageModel.fit([(r["lang"], r["text"]) for r in rows if r["lang"] and r["text"]])
    if len(set(y.tolist())) < 2:
        flat = TextCnn.start()
        flat.out[:] = 0
        flat.base = 4.0 if len(y) and y[0] else -4.0
        return ToxicityModel(flat, languages, np.zeros(len(languages.names)), 0.0)
    aside = np.array([r["doc_id"] % 4 == 1 for r in rows])
    cnn = TextCnn.start().fit([w for w, a in zip(words, aside) if not a], y[~aside])
    vectors = WordVectors(cnn.table)
    z = np.concatenate([cnn.logits(*vectors.of(words[i : i + 64])) for i in range(0, len(words), 64)])
    weight = np.array([totals[int(t)] / max(1, (y == t).sum()) for t in y])
    model = ToxicityModel(cnn, languages, np.zeros(len(languages.names)), 0.0)
    language = model.language_of(WordScores(languages), [t.lower().split() for t in texts])
    model.common = _threshold(z[aside], y[aside], weight[aside], 0.0)
    model.shift = np.array([_threshold(z[m], y[m], weight[m], model.common) for m in (aside & (language == k) for k in range(len(languages.names)))])
    return model


def score_toxicity(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    shared = docs.sparkSession.sparkContext.broadcast(model)  # fixed size: SLOTS x DIM and a trigram table

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        vectors, known = WordVectors(m.cnn.table), WordScores(m.languages)
        for batch in by_bytes(batches, limit=2 << 20):
            bodies = batch.column("body").to_pylist()
            z = m.cnn.logits(*vectors.of([tokens(b) for b in bodies]))
            s = m.scores(z, m.language_of(known, [b.decode("utf-8", "replace").lower().split() for b in bodies]))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return text_bytes(docs).mapInArrow(run, SCHEMA)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    model = train(docs, read_table(spark, sf_dir, "labels"))
    return score_toxicity(docs, model).select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", "predicted")
