"""Exact repeated substrings by prefix-free parsing.

A rolling hash over the bytes triggers wherever it is the minimum of a window,
which cuts every text into phrases that depend on content alone; phrases are at
most a window long.  A string of `LENGTH` bytes belongs to the phrase whose
trigger is the minimum of its first window, so equal strings belong to equal
triggers.  Three levels of the dictionary and the parse decide them, from coarse
to fine, each as a class of equal content (corpus order is needed only up to
`LENGTH` bytes, where rank equality is content equality):

1. parse suffixes from a trigger: a class that occurs once holds no repeat;
2. a whole phrase with all that its strings reach over: a class that occurs
   twice holds only repeats;
3. for phrases in between, dictionary suffix by dictionary suffix, each joined to
   its parse suffix.

Only classes and counts are shuffled, pre-aggregated, never groups of texts.
`phrase_suffix_array` does the full combination for one block of texts.

Edge cases: null and empty texts have no bytes; texts under `LENGTH` bytes lose
nothing; repeated rows are repeats of each other; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, by_bytes, keep_hashed, materialize, mix, read_table, signed, text_bytes

LENGTH = 400
#: Bytes of the rolling hash, and of the window whose minimum triggers.
GRAM, WINDOW = 12, 160


@lru_cache(maxsize=1)
def _bytes_table() -> np.ndarray:
    return mix(np.arange(1, 257, dtype=U64) * U64(0x9E3779B97F4A7C15))


_powers: list[np.ndarray] = []


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64, at least n of each."""
    if not _powers or len(_powers[0]) < n:
        base = 0xD1342543DE82EF95
        n = max(n, 1 << 16)
        up, down = np.full(n, U64(base)), np.full(n, U64(pow(base, -1, 1 << 64)))
        up[0] = down[0] = U64(1)
        _powers[:] = [np.cumprod(up), np.cumprod(down)]
    return _powers[0], _powers[1]


class Rolling:
    """Fingerprints of any substring of one text in constant time (exact up to 64-bit collisions for spans below 1,024 bytes)."""

    def __init__(self, body: bytes):
        raw = np.frombuffer(body, np.uint8)
        self.n = len(raw)
        up, self.down = _power(self.n + 1)
        self.sum = np.zeros(self.n + 1, U64)
        np.cumsum(_bytes_table()[raw] * up[: self.n], out=self.sum[1:])

    def of(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Of body[lo:hi], elementwise."""
        return mix((self.sum[hi] - self.sum[lo]) * self.down[lo] + (hi - lo).astype(U64))


def _window_min(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive values."""
    many = len(h) - w + 1
    pad = -len(h) % w
    blocks = np.concatenate([h, np.full(pad, ~U64(0))]).reshape(-1, w)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[:many], ahead[w - 1 : w - 1 + many])


def triggers(rolling: Rolling, length: int = LENGTH, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(trigger, first start, last start) of each run of string starts that share a trigger; empty for short texts."""
    n = rolling.n - length + 1
    if n <= 0:
        return (np.zeros(0, np.int64),) * 3
    span = np.arange(n + window - 1)
    h = rolling.of(span, span + GRAM)
    low = _window_min(h, window)
    # The last position that attains the minimum of the window from each start: walk by minimum value.
    where = np.flatnonzero(h[: n + window - 1] == _spread(low, window))
    # candidates in order; a start's trigger is the last candidate in its window with the window's minimum
    last = np.searchsorted(where, np.arange(n) + window - 1, "right") - 1
    trigger = where[last]
    wrong = np.flatnonzero(h[trigger] != low)
    while len(wrong):
        last[wrong] -= 1
        trigger[wrong] = where[last[wrong]]
        wrong = wrong[h[trigger[wrong]] != low[wrong]]
    first = np.flatnonzero(np.r_[True, trigger[1:] != trigger[:-1]])
    return trigger[first], first, np.r_[first[1:], n] - 1


def _spread(low: np.ndarray, w: int) -> np.ndarray:
    """At each position the largest minimum among the windows that cover it."""
    padded = np.concatenate([np.zeros(w - 1, U64), low, np.zeros(w - 1, U64)])
    return ~_window_min(~padded, w)


def _phrases(length: int, window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches):
            docs, parts = [], []
            for doc_id, body in zip(batch.column("doc_id").to_pylist(), batch.column("body").to_pylist()):
                if len(body) >= length:
                    r = Rolling(body)
                    t, lo, hi = triggers(r, length, window)
                    parts.append((r.of(t, t + (length - window + 1)), r.of(lo, hi + length) ^ mix((t - lo).astype(U64)), lo, hi))
                    docs.append(np.full(len(t), doc_id, np.int64))
            cols = [np.concatenate(c) for c in zip(*parts)] if parts else [np.zeros(0, U64)] * 2 + [np.zeros(0, np.int64)] * 2
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate(docs) if docs else np.zeros(0, np.int64)), pa.array(signed(cols[0])), pa.array(signed(cols[1])), pa.array(cols[2].astype(np.int32)), pa.array(cols[3].astype(np.int32))],
                names=["doc_id", "suffix", "phrase", "lo", "hi"],
            )

    return run


def _suffixes(length: int):
    """Each dictionary suffix of the wanted phrases, as the fingerprint of the string that starts with it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches):
            for doc_id, body, runs in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "body", "runs"))):
                r = Rolling(body)
                at = np.concatenate([np.arange(x["lo"], x["hi"] + 1) for x in runs])
                own = np.concatenate([np.full(x["hi"] + 1 - x["lo"], x["single"]) for x in runs])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), doc_id, np.int64)), pa.array(at.astype(np.int32)), pa.array(own.astype(bool)), pa.array(signed(r.of(at, at + length)))], names=["doc_id", "at", "single", "print"])

    return run


def _cut(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches):
            rows = []
            for doc_id, body, runs in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "body", "runs"))):
                spans: list[list[int]] = []
                for x in sorted(runs or [], key=lambda x: x["lo"]):
                    lo, hi = x["lo"], x["hi"] + length
                    if spans and lo <= spans[-1][1]:
                        spans[-1][1] = max(hi, spans[-1][1])
                    else:
                        spans.append([lo, hi])
                sha, at = hashlib.sha256(), 0
                for lo, hi in spans:
                    sha.update(body[at:lo])
                    at = hi
                sha.update(body[at:])
                rows.append((doc_id, len(body), sum(hi - lo for lo, hi in spans), len(spans), sha.hexdigest(), spans))
            types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans"])

    return run


def repeated_starts(docs: DataFrame, length: int = LENGTH, window: int = WINDOW) -> DataFrame:
    """doc_id, lo, hi: runs of positions where a string of `length` bytes starts that also starts elsewhere."""
    phrases = materialize(text_bytes(docs).mapInArrow(_phrases(length, window), "doc_id long, suffix long, phrase long, lo int, hi int"), "phrases")
    again = phrases.groupBy("suffix").agg(F.count("*").alias("n")).filter("n > 1").select("suffix")
    near = materialize(phrases.join(again, "suffix"), "near")
    kinds = near.groupBy("suffix", "phrase").agg(F.count("*").alias("n"), F.min(F.struct("doc_id", "lo")).alias("one"))
    mixed = kinds.groupBy("suffix").agg(F.count("*").alias("kinds")).filter("kinds > 1").select("suffix")
    whole = near.join(kinds.filter("n > 1").select("suffix", "phrase"), ["suffix", "phrase"], "left_semi").select("doc_id", "lo", "hi")
    # One phrase of each repeated class stands for it among the undecided ones of the same parse suffix.
    asked = near.join(kinds.join(mixed, "suffix"), ["suffix", "phrase"]).filter((F.col("n") == 1) | (F.struct("doc_id", "lo") == F.col("one")))
    asked = materialize(asked.groupBy("doc_id").agg(F.collect_list(F.struct("lo", "hi", (F.col("n") == 1).alias("single"))).alias("runs")), "asked")
    there = keep_hashed(text_bytes(docs), asked.select("doc_id")).dropDuplicates(["doc_id"])
    prints = materialize(there.join(asked, "doc_id").select("doc_id", "body", "runs").mapInArrow(_suffixes(length), "doc_id long, at int, single boolean, print long"), "prints")
    twice = prints.groupBy("print").agg(F.count("*").alias("n")).filter("n > 1").select("print")
    ones = prints.filter("single").join(twice, "print", "left_semi").select("doc_id", F.col("at").alias("lo"), F.col("at").alias("hi"))
    return whole.union(ones)


def cut_repeats(docs: DataFrame, length: int = LENGTH, window: int = WINDOW) -> DataFrame:
    """Per document: bytes, removed bytes, maximal removed spans and the digest of what is left."""
    runs = repeated_starts(docs, length, window).groupBy("doc_id").agg(F.collect_list(F.struct("lo", "hi")).alias("runs"))
    return text_bytes(docs).join(runs, "doc_id", "left").select("doc_id", "body", "runs").mapInArrow(_cut(length), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<array<long>>")


def phrase_suffix_array(texts: list[bytes], window: int = 8) -> np.ndarray:
    """Suffix array of a block of texts (each closed by a terminator), from the suffixes of the dictionary and of the parse.

    Texts must not hold the bytes 0 and 1.  Phrases end with the trigger gram and
    the next one starts with it, so no phrase suffix longer than the gram is a
    prefix of another one, and ties are settled by the parse alone.
    """
    whole = b"".join(t + b"\x01" for t in texts) + b"\x00"
    gram = 2
    cuts = [0]
    if len(whole) > window + gram:
        r = Rolling(whole)
        at = np.arange(r.n - gram + 1)
        h = r.of(at, at + gram)
        cuts += [int(x) for x in at[(h % U64(window)) == 0] if 0 < x < len(whole) - gram]
    bounds = [(lo, (cuts[k + 1] + gram) if k + 1 < len(cuts) else len(whole)) for k, lo in enumerate(cuts)]
    phrases = [whole[lo:hi] for lo, hi in bounds]
    rank = {p: k for k, p in enumerate(sorted(set(phrases)))}
    parse = np.array([rank[p] for p in phrases], np.int64)
    # Parse suffixes in order, by prefix doubling over phrase ranks.
    order, k = parse.copy(), 1
    while k < len(parse):
        second = np.append(order[k:] + 1, np.zeros(k, np.int64))
        _, order = np.unique(order * (order.max() + 2 + len(parse)) + second, return_inverse=True)
        k *= 2
    after = np.append(order + 1, 0)
    # Dictionary suffixes in order; equal ones are told apart by the parse suffix that follows.
    rows = []
    for j, ((lo, hi), phrase) in enumerate(zip(bounds, phrases)):
        last = j + 1 == len(bounds)
        for o in range(hi - lo - (0 if last else gram)):
            rows.append((phrase[o:], int(after[j + 1]), lo + o))
    rows.sort()
    return np.array([r[2] for r in rows], np.int64)


def op4_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut_repeats(read_table(spark, sf_dir, "documents")).drop("spans")
