"""Quality rules as weak supervision.

Each rule votes keep (+1), drop (-1) or abstains (0) on a document.  A label
model with one keep-rate and one drop-rate per rule and class is fitted by
expectation-maximisation over the counts of vote patterns of *all* documents;
its posterior replaces the usual "all rules must pass".  There are at most
3**len(RULES) patterns, whatever the corpus size, so pattern counts are the only
thing that reaches the driver.

Edge cases: null or empty text has no words, zero counts, and fails the base
rule; repeated rows are scored alike; an empty table gives an empty result;
other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WordHash, by_bytes, materialize, ngram_hashes, read_table, text_bytes

SYMBOLS = b"#*$%&|<>"
WINDOW = 8
FEATURES = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_stop long, n_alpha_words long, n_distinct long, n_end_lines long"
#: Very common short words of the languages served, as evidence of running text.
STOP = frozenset(
    w.encode()
    for w in "the of and to in is that for it with as was be by on der die und das in von zu den mit ist ein nicht le la les de et des en un une que el los las y se por con para del".split()
)

#: (name, expression of the vote): +1 keep, -1 drop, 0 abstain.
RULES: list[tuple[str, str]] = [
    ("length", "CASE WHEN n_words >= 50 THEN 1 WHEN n_words < 25 THEN -1 ELSE 0 END"),
    ("mean_word", "CASE WHEN word_chars BETWEEN 3 * n_words AND 10 * n_words THEN 1 ELSE -1 END"),
    ("symbols", "CASE WHEN 10 * n_symbols <= n_words THEN 1 WHEN 4 * n_symbols > n_words THEN -1 ELSE 0 END"),
    ("dup_lines", "CASE WHEN 10 * n_dup_lines <= n_lines THEN 1 WHEN 10 * n_dup_lines > 3 * n_lines THEN -1 ELSE 0 END"),
    ("repeats", "CASE WHEN 100 * n_repeat_words <= 10 * n_words THEN 1 WHEN 100 * n_repeat_words > 30 * n_words THEN -1 ELSE 0 END"),
    ("stop_words", "CASE WHEN n_stop >= 2 THEN 1 WHEN n_words >= 20 THEN -1 ELSE 0 END"),
    ("alphabetic", "CASE WHEN 10 * n_alpha_words >= 8 * n_words THEN 1 WHEN 10 * n_alpha_words < 6 * n_words THEN -1 ELSE 0 END"),
    ("variety", "CASE WHEN 10 * n_distinct >= 3 * n_words THEN 1 WHEN 10 * n_distinct < 1 * n_words THEN -1 ELSE 0 END"),
]


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    hashes = WordHash()
    for batch in by_bytes(batches):
        rows = []
        for body in batch.column("body").to_pylist():
            words = body.split()
            n = len(words)
            joined = b"".join(words)
            chars = len(joined) if joined.isascii() else len(joined.decode("utf-8", "replace"))
            symbols = len(body) - len(body.translate(None, SYMBOLS))
            lines = [x for x in body.split(b"\n") if x and not x.isspace()]
            repeat = 0
            h = hashes.of(words)
            if n > WINDOW:
                grams = ngram_hashes(h, WINDOW)
                _, where, count = np.unique(grams, return_inverse=True, return_counts=True)
                if len(count) < len(grams):
                    edge = np.zeros(n + 1, np.int64)
                    again = np.flatnonzero(count[where] > 1)
                    np.add.at(edge, again, 1)
                    np.add.at(edge, again + WINDOW, -1)
                    repeat = int((np.cumsum(edge)[:n] > 0).sum())
            distinct = set(words)
            lowered = [w.lower() for w in words]
            rows.append((
                n, chars, symbols, len(lines) - len(set(lines)), repeat, len(lines),
                sum(w in STOP for w in lowered), sum(w.strip(b".,;:!?()\"'").isalpha() or not w.isascii() for w in words),
                len(distinct), sum(x.rstrip()[-1:] in b".!?" for x in lines),
            ))
        columns = [pa.array(c, pa.int64()) for c in zip(*rows)]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *columns], names=[x.split()[0] for x in FEATURES.split(", ")])


def features(docs: DataFrame) -> DataFrame:
    """Counts per document, over whole texts, in one pass without a shuffle."""
    return text_bytes(docs).mapInArrow(_features, FEATURES)


def fit_label_model(patterns: np.ndarray, counts: np.ndarray, rounds: int = 60) -> np.ndarray:
    """Posterior of "good" for each vote pattern (rows of -1/0/+1), by EM over pattern counts.

    Starts from the majority vote; rates are smoothed, so a rule that never
    fires, or always votes alike, stays harmless.
    """
    score = patterns.sum(1) / np.maximum(1, np.abs(patterns).sum(1))
    good = 1 / (1 + np.exp(-4 * score))
    if not len(patterns):
        return good
    votes = (-1, 0, 1)
    for _ in range(rounds):
        prior = (counts @ good + 1) / (counts.sum() + 2)
        log_good, log_bad = np.full(len(good), np.log(prior)), np.full(len(good), np.log(1 - prior))
        for k in range(patterns.shape[1]):
            hit = np.stack([patterns[:, k] == v for v in votes])
            # A weak belief that a rule's vote agrees with the class keeps the classes from swapping names.
            a = hit @ (counts * good) + np.array([1, 2, 6])
            b = hit @ (counts * (1 - good)) + np.array([6, 2, 1])
            log_good += np.log(a / a.sum()) @ hit
            log_bad += np.log(b / b.sum()) @ hit
        good = 1 / (1 + np.exp(np.clip(log_bad - log_good, -50, 50)))
    return good


def score_quality(docs: DataFrame) -> DataFrame:
    """Features, base verdict, posterior and kept flag for every document."""
    spark = docs.sparkSession
    base = "n_words < 20 OR 100 * n_repeat_words > 30 * n_words"
    table = materialize(features(docs).selectExpr("*", f"({base}) AS base_failed", f"concat_ws(',', {', '.join(f'cast({e} AS string)' for _, e in RULES)}) AS pattern"), "quality")
    tally = table.groupBy("pattern").count().collect()  # at most 3**len(RULES) rows
    patterns = np.array([[int(v) for v in r["pattern"].split(",")] for r in tally], np.int64).reshape(len(tally), len(RULES))
    posterior = fit_label_model(patterns, np.array([r["count"] for r in tally], float))
    lookup = spark.createDataFrame([(r["pattern"], float(p)) for r, p in zip(tally, posterior)], "pattern string, quality double")
    return table.join(F.broadcast(lookup), "pattern", "left").withColumn("kept", ~F.col("base_failed") & (F.col("quality") >= 0.5))


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_quality(read_table(spark, sf_dir, "documents")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "quality"
    )
