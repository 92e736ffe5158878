"""Near-duplicate documents by min-max hashing, with links confirmed on full shingle sets.

Each permutation is evaluated once per shingle and both its minimum and its
maximum are kept, so a signature of 2k values costs k evaluations; bands are cut
from the minima and from the maxima.  Equal sets collapse to one class first.
Members of a band bucket meet in place, as rows sorted by bucket that carry a
parity sketch of their set, a lower bound of the symmetric difference: only a
forest of the pairs that the sketch lets pass leaves the bucket, at most one
pair per member.  Links are confirmed on full sets.  Where a pair of a bucket is
refused, its members that stand in different components meet again, with ever
more partners, until no untried pair could join two components.

Edge cases: null, empty and white-space texts have no shingles, are their own
component and are kept; texts shorter than a shingle are one shingle; repeated
rows share a class; rows without an id share the component of equal texts but
hold no links of their own; an empty table gives an empty result; other columns
are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, by_bytes, keep_hashed, materialize, mix, ngram_hashes, read_table, signed, text_bytes, words_of
from .components import connected_components

#: Bits of the parity sketch; larger sets keep two sampled halves.
SKETCH = 1024
#: First members of a bucket that the others are held against at first.
HEADS = 4096
#: Rows of one step of the bucket search.
CHUNK = 1 << 15


def shingles(body: bytes, width: int) -> np.ndarray:
    """Sorted distinct shingle hashes of a text, ASCII letters lower-cased."""
    return np.unique(ngram_hashes(words_of(body)[0], width))


def _parity(h: np.ndarray, bits: int) -> bytes:
    return np.packbits((np.bincount((h & U64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(np.uint8)).tobytes()


def sample_level(n: np.ndarray) -> np.ndarray:
    """0: the sketch holds the whole set; j: its halves hold 1/2**j and 1/2**(j+1) of it, by hash."""
    return np.where(n <= SKETCH, 0, np.log2(np.maximum(n, 1) / (SKETCH // 2)).astype(np.int64))


def sketch(s: np.ndarray) -> bytes:
    h = mix(s ^ U64(0x2545F4914F6CDD1D))
    if not (level := int(sample_level(np.array(len(s))))):
        return _parity(h, SKETCH)
    return b"".join(_parity(h[h >> U64(64 - j) == 0], SKETCH // 2) for j in (level, level + 1))


def band_plan(percent: int, miss: float = 1e-6) -> tuple[int, int]:
    """(bands, rows per band): the even number of bands that misses a pair at the threshold with probability below `miss`."""
    rows = 5 if percent >= 85 else 4
    bands = int(np.ceil(np.log(miss) / np.log(1 - (percent / 100) ** rows)))
    return bands + bands % 2, rows


def _signatures(width: int, bands: int, rows: int):
    k = bands // 2 * rows
    rng = np.random.default_rng(20_240_229)
    a = rng.integers(0, 2**63, k, dtype=U64) * U64(2) + U64(1)
    b = rng.integers(0, 2**63, k, dtype=U64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches):
            out, n, d1, d2, odd = [], [], [], [], []
            for body in batch.column("body").to_pylist():
                s = shingles(body, width)
                odd.append(sketch(s))
                n.append(len(s))
                d1.append(int(mix(s + U64(1)).sum(dtype=U64)) if len(s) else 0)
                d2.append(int(np.bitwise_xor.reduce(mix(s ^ a[0]))) if len(s) else 0)
                if len(s):
                    low, high = np.full(k, ~U64(0)), np.zeros(k, U64)
                    for lo in range(0, len(s), 4096):
                        h = s[lo : lo + 4096, None] * a + b
                        h ^= h >> U64(29)
                        low, high = np.minimum(low, h.min(0)), np.maximum(high, h.max(0))
                    out.append(np.concatenate([low, high]).reshape(bands, rows))
                else:
                    out.append(np.zeros((bands, rows), U64))
            sig = np.stack(out)
            key = np.zeros(sig.shape[:2], U64) + np.arange(bands, dtype=U64)
            for r in range(rows):
                key = mix(key * U64(0x9E3779B97F4A7C15) + sig[:, :, r])
            flat = pa.array(signed(key.ravel()))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(signed(np.array(d1, U64))), pa.array(signed(np.array(d2, U64))), pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1, dtype=np.int32) * bands), flat), pa.array(odd, pa.binary())],
                names=["doc_id", "n", "d1", "d2", "bands", "sketch"],
            )

    return run


def _confirm(width: int, percent: int):
    """Keep the pairs whose full sets reach the threshold; a pivot's set is built once per run of its pairs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, own = None, None
        for batch in batches:
            good = []
            for p, tp, tx in zip(batch.column("p").to_pylist(), batch.column("tp").to_pylist(), batch.column("tx").to_pylist()):
                if last != p:
                    last, own = p, shingles(tp, width)
                x = shingles(tx, width)
                at = np.searchsorted(own, x)
                both = int((own[np.minimum(at, len(own) - 1)] == x).sum()) if len(own) and len(x) else 0
                good.append(100 * both >= percent * (len(own) + len(x) - both) and both > 0)
            keep = pa.array(good, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("p").filter(keep), batch.column("x").filter(keep)], names=["a", "b"])

    return run


def _linked(pairs: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """Confirmed links among pairs(p, x)."""
    full = pairs.join(texts.select(F.col("doc_id").alias("x"), F.col("body").alias("tx")), "x").join(texts.select(F.col("doc_id").alias("p"), F.col("body").alias("tp")), "p")
    return full.select("p", "x", "tp", "tx").mapInArrow(_confirm(width, percent), "a long, b long")


def _plausible(n: np.ndarray, words: np.ndarray, a: np.ndarray, b: np.ndarray, percent: int) -> np.ndarray:
    """Which pairs (a, b) can reach the threshold by size and sketch.  A whole sketch never errs; a sampled one is given 5.5 deviations."""
    some = np.flatnonzero(100 * np.minimum(n[a], n[b]) >= percent * np.maximum(n[a], n[b]))
    a, b = a[some], b[some]
    most = (100 - percent) * (n[a] + n[b]) // (100 + percent)
    la, lb = sample_level(n[a]), sample_level(n[b])
    ok = np.ones(len(a), bool)
    whole = np.flatnonzero((la == 0) & (lb == 0))
    ok[whole] = np.bitwise_count(words[a[whole]] ^ words[b[whole]]).sum(axis=1, dtype=np.int64) <= most[whole]
    half = words.shape[1] // 2
    for level, left, right in ((la, 0, 0), (la, 0, 1), (lb, 1, 0)):  # the sample that both hold
        fits = (la > 0) & (lb > 0) & ((la == lb) if left == right else (lb - la == left - right))
        at = np.flatnonzero(fits)
        if len(at):
            x, y = words[a[at], left * half : (left + 1) * half], words[b[at], right * half : (right + 1) * half]
            odd = np.bitwise_count(x ^ y).sum(axis=1, dtype=np.int64)
            mean = most[at] / 2.0 ** (np.maximum(la, lb)[at])
            high = mean + 5.5 * np.sqrt(mean) + 5.5
            bits = SKETCH // 2
            expected = bits / 2 * (1 - np.exp(-2 * high / bits))
            ok[at] = odd <= expected + 5.5 * np.sqrt(bits) / 2
    return some[ok]


def _meet(percent: int, quota: int | None, heads: int):
    """Pairs worth a test among rows sorted by bucket, earlier ids first.

    Without a quota: a forest of the plausible pairs of each bucket.  With one:
    every row's first `quota` plausible partners in other components (column c).
    `more` marks rows of which something was left out: by the quota, or since a
    bucket is longer than `heads`; no more rows of a bucket are held at once.
    """

    def group(cols: dict[str, np.ndarray], words: np.ndarray) -> pa.RecordBatch:
        key, n, x = cols["bucket"], cols["n"], cols["x"]
        many = len(key)
        first = np.maximum.accumulate(np.where(np.r_[True, key[1:] != key[:-1]], np.arange(many), 0))
        label = np.where(cols["tie"] < 0, np.arange(many), cols["tie"]) if quota is None else np.unique(cols["c"], return_inverse=True)[1]
        into, got = np.arange(many), np.zeros(many, np.int64)
        later, earlier, rows, j = [], [], np.flatnonzero(cols["fresh"]), 0
        while j < heads and len(rows := rows[(rows - first[rows] > j) & (got[rows] < (quota or many))]):
            other = rows[label[rows] != label[first[rows] + j]]
            other = other[_plausible(n, words, other, first[other] + j, percent)]
            if quota is None and len(other):
                old, one = np.unique(label[other], return_index=True)
                other = other[one]
                into[old] = label[first[other] + j]
                label = into[label]
                into[old] = old
            else:
                got[other] += 1
            later.append(other)
            earlier.append(first[other] + j)
            j += 1
        cut = cols["fresh"] & ((np.arange(many) - first > heads) | (got >= (quota or many)))
        alone = np.flatnonzero(cut)
        a, b = np.concatenate([*later, alone]).astype(np.int64), np.concatenate([*earlier, alone]).astype(np.int64)
        root = np.full(many, many)
        np.minimum.at(root, label, np.arange(many))
        cols["tie"] = root[label]  # the first row that a row hangs together with so far
        return pa.RecordBatch.from_arrays([pa.array(key[a]), pa.array(x[b]), pa.array(x[a])], names=["bucket", "p", "x"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[dict[str, np.ndarray], np.ndarray]] = []
        size = 0

        def step(last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held, size
            cols = {c: np.concatenate([h[c] for h, _ in held]) for c in held[0][0]}
            words = np.concatenate([w for _, w in held])
            cut = len(words) if last else int(np.searchsorted(cols["bucket"], cols["bucket"][-1]))
            if cut:
                yield group({c: v[:cut] for c, v in cols.items()}, words[:cut])
                held = [({c: v[cut:] for c, v in cols.items()}, words[cut:])]
            else:  # one bucket fills the step: later rows need its heads only
                yield group(cols, words)
                held = [({c: v[: heads + 1] for c, v in cols.items()}, words[: heads + 1])]
                held[0][0]["fresh"] = np.zeros(len(held[0][1]), bool)
            size = 0

        for batch in batches:
            if not batch.num_rows:
                continue
            cols = {c: np.asarray(batch.column(c)) for c in batch.schema.names if c != "sketch"} | {"fresh": np.ones(batch.num_rows, bool), "tie": np.full(batch.num_rows, -1)}
            held.append((cols, np.frombuffer(b"".join(batch.column("sketch").to_pylist()), U64).reshape(batch.num_rows, -1)))
            size += batch.num_rows
            if size >= CHUNK + heads:
                yield from step(False)
        if held:
            yield from step(True)

    return run


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of docs(doc_id, text, ...)."""
    bands, rows = band_plan(percent)
    table = materialize(text_bytes(docs).mapInArrow(_signatures(width, bands, rows), "doc_id long, n long, d1 long, d2 long, bands array<long>, sketch binary"), "signatures")
    key = ["n", "d1", "d2"]
    filled = table.filter("n > 0")
    classes = materialize(filled.groupBy(*key).agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies")).filter("copies > 1").drop("copies"), "classes")
    # Only sets that may occur twice are shuffled to find the one that stands for its class.
    copied = keep_hashed(filled, classes, "d1").join(classes, key, "left").filter("doc_id = coalesce(rep, doc_id)").dropDuplicates(["doc_id", *key])
    single = keep_hashed(filled, classes, "d1", rest=True).filter(F.col("doc_id").isNotNull())
    reps = materialize(copied.select(*table.columns).union(single), "classes")
    postings = reps.select(F.col("doc_id").alias("x"), F.explode("bands").alias("bucket"))
    shared = materialize(postings.groupBy("bucket").agg(F.count("*").alias("mates")).filter("mates > 1").select("bucket"), "shared")
    live = materialize(keep_hashed(postings, shared, "bucket").join(shared, "bucket").select("bucket", "x"), "live")
    members = materialize(keep_hashed(reps.select(F.col("doc_id").alias("x"), "n", "sketch"), live.select("x").distinct(), "x"), "sketches")
    texts = materialize(keep_hashed(text_bytes(docs), live.select(F.col("x").alias("doc_id")).distinct()).dropDuplicates(["doc_id"]), "texts")

    def met(rows: DataFrame, quota: int | None, heads: int) -> DataFrame:
        sorted_rows = rows.join(members, "x").repartition("bucket").sortWithinPartitions("bucket", "x")
        return materialize(sorted_rows.mapInArrow(_meet(percent, quota, heads), "bucket long, p long, x long"), "met")

    def confirmed(pairs: DataFrame) -> DataFrame:
        return materialize(_linked(pairs, texts, width, percent), "confirmed")

    def still_open(found: DataFrame, refused: DataFrame) -> DataFrame:
        """Buckets in which a pair was refused or left out, and that hold more than one component."""
        doubt = found.join(refused, ["p", "x"], "left_semi").select("bucket").union(found.filter("p = x").select("bucket")).distinct()
        rest = live.join(doubt, "bucket").join(labels, live["x"] == labels["node"], "left").select("bucket", "x", F.coalesce("component", "x").alias("c"))
        apart = rest.groupBy("bucket").agg(F.min("c").alias("c0"), F.max("c").alias("c1")).filter("c0 < c1").select("bucket")
        return materialize(rest.join(apart, "bucket"), "open")

    found, quota, heads = met(live, None, HEADS), None, HEADS
    tested = materialize(found.filter("p <> x").select("p", "x").distinct(), "tested")
    links = confirmed(tested)
    refused = tested.join(links.select(F.col("a").alias("p"), F.col("b").alias("x")), ["p", "x"], "left_anti")
    labels = connected_components(links)
    rest = still_open(found, refused)
    while not rest.isEmpty():
        quota, heads = (quota or 1) * 64, heads * 8 if quota else heads
        found = met(rest, quota, heads)
        fresh = materialize(found.filter("p <> x").select("p", "x").distinct().join(tested, ["p", "x"], "left_anti"), "tested")
        tested, links = tested.union(fresh), links.union(confirmed(fresh))
        labels = connected_components(links)
        rest = still_open(found.filter("p = x"), tested)  # what no quota cut has now been tried in full
    out = table.select("doc_id", *key).join(classes, key, "left").select("doc_id", "n", F.coalesce("rep", "doc_id").alias("rep"))
    out = out.join(labels, out["rep"] == labels["node"], "left")
    component = F.coalesce("component", "rep")
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("doc_id") == component, component.isNull()).alias("kept"))


def op1_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read_table(spark, sf_dir, "documents"), width=3, percent=85)


def near_dup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: the one with the smallest id."""
    gone = near_duplicates(docs).filter(~F.col("kept")).select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
