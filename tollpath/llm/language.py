"""Language identification as mixture inference.

A document is a bag of words, each drawn from one of the known languages; a
language is a smoothed model of byte trigrams.  Expectation-maximisation
estimates the proportions of all languages in a document, then the language set
is chosen by penalised likelihood (half a log of the word count per further
language).  The prediction is the largest share within that set.

Training reads a bounded, hash-chosen sample of rows (`TRAIN_ROWS`); inference
covers whole texts, one pass, no shuffle.

Edge cases: null text, empty text and text without a letter give `und` with
score 0 and an empty language set; repeated rows get equal results; with no
training rows every document is `und`; an empty table gives an empty result;
other columns are ignored unless asked for.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bounded_sample, by_bytes, held_out, read_table, small_batches, text_bytes

TRAIN_ROWS = 6_000
BUCKETS = 1 << 16
ROUNDS = 12
LETTER = re.compile(rb"[A-Za-z]")
SCHEMA = "doc_id long, lang_pred string, score double, langs array<string>, shares array<double>"


def _grams(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of every byte trigram of `` word ``, and where each word's run starts."""
    flat = np.frombuffer(b" " + b"  ".join(words) + b" ", np.uint8).astype(np.uint32)
    code = flat[:-2] | flat[1:-1] << np.uint32(8) | flat[2:] << np.uint32(16)
    size = np.fromiter(map(len, words), np.int64, len(words))
    starts = np.concatenate([[0], np.cumsum(size + 2)[:-1]])
    bucket = (code * np.uint32(2654435761)) >> np.uint32(16)
    inside = np.ones(len(code), bool)  # the windows that straddle two words count for neither
    over = (starts[1:, None] + np.array([-1, -2])).ravel()
    inside[over] = False
    return np.where(inside, bucket, BUCKETS).astype(np.int64), starts


@dataclass
class LanguageModel:
    """Log-probabilities of trigram buckets, one row per language; the last column is a neutral 0."""

    names: list[str]
    table: np.ndarray

    @classmethod
    def fit(cls, rows: list[tuple[str, str]]) -> LanguageModel:
        names = sorted({lang for lang, _ in rows})
        counts = np.full((len(names), BUCKETS + 1), 0.05)
        texts = defaultdict(list)
        for lang, text in rows:
            texts[lang].append(text)
        for k, name in enumerate(names):
            for text in texts[name]:
                if words := text.lower().encode().split():
                    counts[k] += np.bincount(_grams(words)[0], minlength=BUCKETS + 1)
        counts[:, BUCKETS] = 0
        table = np.log(np.maximum(counts, 1e-9) / np.maximum(1, counts.sum(1, keepdims=True)))
        table[:, BUCKETS] = 0
        return cls(names, table.astype(np.float32))

    def words(self, words: list[bytes]) -> np.ndarray:
        """Log-likelihood of each word under each language."""
        bucket, starts = _grams(words)
        return np.add.reduceat(self.table[:, bucket], starts, axis=1).T


class WordScores:
    """word -> row of log-likelihoods, for a bounded number of words."""

    def __init__(self, model: LanguageModel, bound: int = 300_000):
        self.model, self.bound = model, bound
        self.clear()

    def clear(self) -> None:
        self.row: dict[str, int] = {}
        self.scores = np.empty((0, len(self.model.names)), np.float32)

    def of(self, docs: list[list[str]]) -> np.ndarray:
        if len(self.row) > self.bound:
            self.clear()
        fresh = list({w for words in docs for w in words} - self.row.keys())
        if fresh:
            base = len(self.row)
            self.row.update(zip(fresh, range(base, base + len(fresh))))
            self.scores = np.concatenate([self.scores, self.model.words([w.encode("utf-8", "replace") for w in fresh])])
        return self.scores[np.fromiter((self.row[w] for words in docs for w in words), np.int64, sum(map(len, docs)))]


def _em(p: np.ndarray, starts: np.ndarray, sizes: np.ndarray, mask: np.ndarray, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """Shares per document over the allowed languages, and the log-likelihood at those shares."""
    share = mask / np.maximum(1, mask.sum(1, keepdims=True))
    of = np.repeat(np.arange(len(sizes)), sizes)
    for _ in range(rounds):
        r = p * share[of]
        total = np.maximum(r.sum(1, keepdims=True), 1e-30)
        share = np.add.reduceat(r / total, starts, axis=0) / sizes[:, None]
    return share, np.add.reduceat(np.log(np.maximum((p * share[of]).sum(1), 1e-30)), starts)


def infer(scores: np.ndarray, sizes: np.ndarray, penalty: float = 0.5) -> np.ndarray:
    """Shares (documents x languages) of the language set with the best penalised likelihood; every size is above 0."""
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    top = scores.max(1, keepdims=True)
    p = np.exp(np.maximum(scores - top, -40.0))
    many = p.shape[1]
    full, _ = _em(p, starts, sizes, np.ones((len(sizes), many)))
    order = np.argsort(-full, axis=1, kind="stable")
    single = np.add.reduceat(scores - top, starts, axis=0)
    first = single.argmax(1)
    best = np.zeros_like(full)
    best[np.arange(len(sizes)), first] = 1
    value = single.max(1).astype(np.float64)
    todo = np.arange(len(sizes))
    for k in range(2, many + 1):
        todo = todo[full[todo, order[todo, k - 1]] * sizes[todo] >= 1]  # a further language must explain a word
        if not len(todo):
            break
        mask = np.zeros((len(todo), many))
        mask[np.arange(len(todo))[:, None], order[todo, :k]] = 1
        some = np.concatenate([np.arange(starts[t], starts[t] + sizes[t]) for t in todo])
        own = sizes[todo]
        share, ll = _em(p[some], np.concatenate([[0], np.cumsum(own)[:-1]]), own, mask)
        gain = ll - penalty * (k - 1) * np.log(own + 1.0) - value[todo]
        won = gain > 0
        best[todo[won]] = share[won]
        value[todo[won]] += gain[won]
    return best


def _predict(model: LanguageModel):
    def run(batches: Iterator[pa.RecordBatch], known: WordScores | None = None) -> Iterator[pa.RecordBatch]:
        known = known or WordScores(model)
        for batch in by_bytes(batches, limit=2 << 20):
            bodies = batch.column("body").to_pylist()
            texts = [b.decode("utf-8", "replace").lower() for b in bodies]
            docs = [t.split() if LETTER.search(b) or any(map(str.isalpha, t)) else [] for b, t in zip(bodies, texts)]
            full = [i for i, d in enumerate(docs) if d and model.names]
            pred, score, langs, shares = ["und"] * len(docs), [0.0] * len(docs), [[] for _ in docs], [[] for _ in docs]
            if full:
                got = infer(known.of([docs[i] for i in full]), np.array([len(docs[i]) for i in full]))
                for i, row in zip(full, got):
                    rank = sorted(np.flatnonzero(row > 0), key=lambda k: (-row[k], k))
                    pred[i], score[i] = model.names[rank[0]], float(min(1.0, row[rank[0]]))
                    langs[i], shares[i] = [model.names[k] for k in rank], [float(row[k]) for k in rank]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(pred), pa.array(score), pa.array(langs, pa.list_(pa.string())), pa.array(shares, pa.list_(pa.float64()))],
                names=["doc_id", "lang_pred", "score", "langs", "shares"],
            )

    return run


def train(docs: DataFrame, bound: int = TRAIN_ROWS) -> LanguageModel:
    """Fit on at most about `bound` rows that have a language and are not held out."""
    rows = bounded_sample(docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))), bound)
    return LanguageModel.fit([(r["lang"], r["text"]) for r in rows.select("lang", "text").collect()])


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    return text_bytes(docs).mapInArrow(_predict(model), SCHEMA)


def op6_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return identify(docs, train(docs)).select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "lang_pred", "score", "langs")


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str, min_share: float = 0.4) -> DataFrame:
    """Reject documents without a language or without a dominant one; the rest keep all their columns."""
    model = train(docs)
    names = docs.columns
    small_batches(spark)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        run, known = _predict(model), WordScores(model)
        for batch in batches:
            for part in by_bytes(iter([batch]), "text"):
                body = pc.fill_null(part.column("text").cast(pa.binary()), b"")
                ids = pa.array(range(part.num_rows), pa.int64())
                out = list(run(iter([pa.RecordBatch.from_arrays([ids, body], names=["doc_id", "body"])]), known))
                good = [p != "und" and s >= min_share for x in out for p, s in zip(x.column("lang_pred").to_pylist(), x.column("score").to_pylist())]
                yield part.filter(pa.array(good))

    return docs.select(*names).mapInArrow(keep, docs.schema)
