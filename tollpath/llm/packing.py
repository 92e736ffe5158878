"""Best-fit packing of token pieces into fixed-length sequences.

Linear grouping: the histogram of piece lengths (at most `CAPACITY` rows,
whatever the corpus) goes to the driver.  Large lengths are rounded up within
groups of equal cardinality, the few rounded sizes are packed by the best
configurations, the real lengths then take the rounded places, and the small
pieces go best-fit into what is left.  What comes back is a list of *runs*: so
many sequences with the same lengths in the same order.  Pieces find their
place by their rank within their length, so nothing per document is collected.

Edge cases: null and empty texts are one piece holding only the end id;
documents longer than a sequence are cut into full pieces with the remainder
first; repeated rows are packed like any others; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import bisect
import json
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import by_bytes, crc_ids, materialize, read_table, text_bytes

CAPACITY = 2048
END_ID = 0
GROUPS = 2048
SMALL = CAPACITY // 8
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, part int, rank long"


def vocabulary_path(name: str) -> str:
    from tollpath import _tokenizer_assets

    return _tokenizer_assets.path(name)


@lru_cache(maxsize=2)
def byte_encoder(path: str):
    """text -> ids of a byte-level BPE vocabulary file of the tokenizers library.

    The file's merges are run by tiktoken, which is several times faster; the
    two are compared on a set of probes when a worker starts.
    """
    import tiktoken
    from tokenizers import Tokenizer

    model = json.load(open(path, encoding="utf-8"))
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # fixed values: bytes that byte-level BPE writes as themselves
    letters = {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in set(shown))}
    special = {t["content"]: t["id"] for t in model["added_tokens"]}
    ranks = {bytes(letters[c] for c in token): i for token, i in model["model"]["vocab"].items() if token not in special}
    # fixed values: the split pattern that the ByteLevel pre-tokenizer stands for
    pattern = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
    fast = tiktoken.Encoding("bytes", pat_str=pattern, mergeable_ranks=ranks, special_tokens=special)
    slow = Tokenizer.from_file(path)
    for probe in ("", " ", "Die  Straße\n\n\tist 12,5 km lang's", "a<|endoftext|>b", " é́  x  ", "𝒳 日本 語!!"):
        if fast.encode(probe, allowed_special="all") != slow.encode(probe, add_special_tokens=False).ids:
            raise ValueError(f"the two tokenizers disagree on {probe!r}")
    return lambda text: fast.encode(text, allowed_special="all")


def _pieces(path: str, capacity: int, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = byte_encoder(path)
        part, seen = TaskContext.get().partitionId(), Counter()
        for batch in by_bytes(batches):
            rows = []
            for doc_id, body in zip(batch.column("doc_id").to_pylist(), batch.column("body").to_pylist()):
                ids = np.array([*encode(body.decode("utf-8", "replace")), end_id], "<u4")
                first = len(ids) % capacity or capacity
                cuts = [0, *range(first, len(ids) + 1, capacity)]
                for k, (lo, hi) in enumerate(zip(cuts, cuts[1:])):
                    rows.append((doc_id, k, lo, hi - lo, crc_ids(ids[lo:hi]), part, seen[hi - lo]))
                    seen[hi - lo] += 1
            types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types)], names=[x.split()[0] for x in PIECES.split(", ")])

    return run


def token_pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """Pieces with their rank among equal lengths of their task, written once so that ranks stay put."""
    return materialize(text_bytes(docs).mapInArrow(_pieces(path, capacity, end_id), PIECES), "pieces")


def plan_runs(counts: dict[int, int], capacity: int = CAPACITY, groups: int = GROUPS, small: int = SMALL) -> list[tuple[tuple[int, ...], int]]:
    """(lengths of a sequence, how many such sequences) for a histogram of lengths."""
    left = {n: c for n, c in counts.items() if c > 0}
    runs: list[tuple[tuple[int, ...], int]] = []
    if full := left.pop(capacity, 0):
        runs.append(((capacity,), full))
    large = sorted((n for n in left if n > small), reverse=True)
    total = sum(left[n] for n in large)
    # Linear grouping: equal numbers of pieces per group, each standing for its longest member.
    rounded: dict[int, int] = {}
    members: dict[int, list[list[int]]] = {}
    share, taken, head = max(1, -(-total // groups)), 0, None
    for n in large:
        c = left[n]
        while c:
            if head is None or taken == share:
                head, taken = n, 0
            k = min(c, share - taken)
            rounded[head] = rounded.get(head, 0) + k
            members.setdefault(head, []).append([n, k])
            c, taken = c - k, taken + k
    # Configurations: the best filled one over the sizes still in stock, as often as the stock allows.
    bins: list[tuple[tuple[int, ...], int]] = []
    stock = dict(rounded)
    while stock:
        config = _best_config(stock, capacity)
        times = min(stock[n] // k for n, k in Counter(config).items())
        bins.append((config, times))
        for n, k in Counter(config).items():
            stock[n] -= k * times
            if not stock[n]:
                del stock[n]
    # The real lengths take the rounded places, longest first within a group.
    real: list[tuple[tuple[int, ...], int]] = []
    for config, times in bins:
        while times:
            slots, step = [], times
            need = Counter(config)
            for n, k in need.items():  # split where a group's current length runs out
                for piece in members[n]:
                    if piece[1]:
                        if piece[1] >= k:
                            step = min(step, piece[1] // k)
                        else:
                            step = 1
                        break
            for n, k in need.items():
                want = k * step
                picked = []
                for piece in members[n]:
                    got = min(piece[1], want)
                    piece[1] -= got
                    want -= got
                    picked += [piece[0]] * (got // step if step > 1 else got)
                    if not want:
                        break
                slots += picked
            real.append((tuple(slots), step))
            times -= step
    # Best fit for the small ones: each goes where it leaves least, in whole runs of equal sequences.
    rooms: dict[int, list[list]] = {}
    keys: list[int] = []

    def put(lengths: tuple[int, ...], times: int) -> None:
        room = capacity - sum(lengths)
        if room not in rooms:
            rooms[room] = []
            bisect.insort(keys, room)
        rooms[room].append([lengths, times])

    for lengths, times in real:
        put(lengths, times)
    for n in sorted((n for n in left if n <= small), reverse=True):
        c = left[n]
        while c:
            at = bisect.bisect_left(keys, n)
            if at == len(keys):
                fit = capacity // n
                if c >= fit:
                    put((n,) * fit, c // fit)
                    c %= fit
                    continue
                put((n,) * c, 1)
                break
            room = keys[at]
            lengths, times = rooms[room].pop()
            if not rooms[room]:
                del rooms[room]
                keys.pop(at)
            fit = min(room // n, c)
            use = min(times, max(1, c // fit))
            if use < times:
                put(lengths, times - use)
            put(lengths + (n,) * fit, use)
            c -= fit * use
    runs += [(tuple(lengths), times) for room in rooms.values() for lengths, times in room]
    return runs


def _best_config(stock: dict[int, int], capacity: int) -> tuple[int, ...]:
    """A fullest multiset of the sizes in stock that holds the largest size: subset sums as bit sets."""
    sizes = sorted(stock, reverse=True)
    start = sizes[0]
    room = capacity - start
    reach, step = 1, {0: None}
    mask = (1 << (room + 1)) - 1
    for n in sizes:
        for _ in range(min(stock[n] - (n == start), room // n)):
            fresh = (reach << n) & mask & ~reach
            if not fresh:
                break
            reach |= fresh
            while fresh:
                low = fresh & -fresh
                at = low.bit_length() - 1
                step[at] = n
                fresh ^= low
    config, at = [start], reach.bit_length() - 1
    while at:
        config.append(step[at])
        at -= step[at]
    used = Counter(config)
    if any(k > stock[n] for n, k in used.items()):  # the walk mixed two uses of one size: fall back to greedy
        config, at, free = [start], room, dict(stock)
        free[start] -= 1
        for n in sizes:
            while free[n] and n <= at:
                config.append(n)
                free[n] -= 1
                at -= n
    return tuple(config)


def _places(runs: list[tuple[tuple[int, ...], int]], capacity: int) -> dict[int, np.ndarray]:
    """Per length: rows (first rank, first sequence, pieces of this length per sequence, offset of the first), by rank."""
    out: dict[int, list] = {}
    used: Counter = Counter()
    sequence = 0
    for lengths, times in runs:
        at = 0
        for n, k in sorted(Counter(lengths).items(), reverse=True):
            out.setdefault(n, []).append((used[n], sequence, k, at))
            used[n] += k * times
            at += n * k
        sequence += times
    return {n: np.array(rows, np.int64) for n, rows in out.items()}


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Give every piece a sequence_id and an offset."""
    spark = pieces.sparkSession
    tally = pieces.groupBy("length", "part").agg(F.count("*").alias("n"))
    before = tally.withColumn("before", F.coalesce(F.sum("n").over(Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("n")
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    places = spark.sparkContext.broadcast(_places(plan_runs(histogram, capacity), capacity))  # a few rows per length

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = places.value
        for batch in batches:
            length, rank = np.asarray(batch.column("length")), np.asarray(batch.column("rank"))
            sequence, offset = np.empty_like(length), np.empty_like(length)
            for n in np.unique(length):
                mine = np.flatnonzero(length == n)
                rows = table[int(n)]
                row = rows[np.searchsorted(rows[:, 0], rank[mine], "right") - 1]
                gone = rank[mine] - row[:, 0]
                sequence[mine] = row[:, 1] + gone // row[:, 2]
                offset[mine] = row[:, 3] + gone % row[:, 2] * n
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")), pa.array(sequence), pa.array(offset)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    ranked = pieces.join(before, ["length", "part"]).withColumn("rank", F.col("rank") + F.col("before"))
    return ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "rank").mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(token_pieces(read_table(spark, sf_dir, "documents"), vocabulary_path("byte_bpe_50k.json")))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The last stage: where every piece of every kept document goes."""
    return pack(token_pieces(docs, vocabulary_path("byte_bpe_50k.json")))
