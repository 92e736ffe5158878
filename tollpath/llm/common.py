"""Pieces the text operators share: shared-folder tables, Arrow batches, word hashing.

Every intermediate table goes to the folder named by ``spark.checkpoint.dir``,
so a lost executor costs a re-run of some tasks and nothing else.
"""

from __future__ import annotations

import re
import tempfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
#: Largest number of text bytes that one numpy step works on.
SLICE_BYTES = 4 << 20
_own: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """The shared folder of this session; a temporary one only where none is set and all runs in one process."""
    root = spark.conf.get("spark.checkpoint.dir", None) or _own.get(spark.sparkContext.applicationId)
    if not root:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = _own[spark.sparkContext.applicationId] = tempfile.mkdtemp(prefix="tollpath-")
    return root.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write once into the shared folder and read back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_batches(spark: SparkSession, rows: int = 2_000) -> None:
    """Arrow batches of texts stay small: a run-time setting, lowered only."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(name)) > rows:
        spark.conf.set(name, rows)


def text_bytes(docs: DataFrame, *extra: str) -> DataFrame:
    """(doc_id, body) with body = the whole text as UTF-8 bytes, null read as empty."""
    small_batches(docs.sparkSession)
    return docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("body"), *extra)


def by_bytes(batches: Iterator[pa.RecordBatch], column: str = "body", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut batches so that each holds about `limit` bytes of `column` (a longer row stays whole)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0))
        part = np.cumsum(sizes.astype(np.int64)) // limit
        cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
        for lo, hi in zip(cuts, cuts[1:]):
            if hi > lo:
                yield batch.slice(lo, hi - lo)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: spreads every input bit over the whole word."""
    x = x ^ (x >> U64(31))
    x = x * U64(0x7FB5D329728EA185)
    x = x ^ (x >> U64(27))
    x = x * U64(0x81DADEF4BC2DD44D)
    return x ^ (x >> U64(33))


class WordHash(dict):
    """bytes -> 64-bit hash, remembered for a bounded number of words."""

    def __init__(self, bound: int = 400_000):
        super().__init__()
        from xxhash import xxh3_64_intdigest

        self.bound, self.digest = bound, xxh3_64_intdigest

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.bound:
            self.clear()
        h = self[word] = self.digest(word)
        return h

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), U64, len(words))


#: White space of bytes.split.
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def words_of(body: bytes, lower: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(64-bit hash, first byte, end) of every word of a text, ASCII letters lower-cased or as they are; no object per word is made."""
    raw = np.frombuffer(body, np.uint8)
    raw = _LOWER[raw] if lower else raw
    edge = np.flatnonzero(np.diff(_SPACE[raw], prepend=True, append=True))
    start, end = edge[::2], edge[1::2]
    size = end - start
    view = np.ndarray(len(raw) + 1, "<u8", np.concatenate([raw, np.zeros(8, np.uint8)]).data, strides=(1,))
    h = np.zeros(len(start), U64)
    left, at, rest = np.arange(len(start)), start, size
    while len(left):  # eight bytes of every word that has them
        part = view[at] & np.where(rest >= 8, ~U64(0), (U64(1) << (U64(8) * np.minimum(rest, 7).astype(U64))) - U64(1))
        h[left] = mix((h[left] ^ part) * U64(0x9E3779B97F4A7C15) + np.minimum(rest, 8).astype(U64))
        more = np.flatnonzero(rest > 8)
        left, at, rest = left[more], at[more] + 8, rest[more] - 8
    return h, start, end


def spare_name(taken: list[str], base: str) -> str:
    """A column name that no column has, whatever its case."""
    used = {c.lower() for c in taken}
    while base.lower() in used:
        base += "_"
    return base


def ngram_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all n-word windows; fewer than n words give the whole sequence as one, none give none."""
    if not len(h):
        return h
    width = min(n, len(h))
    out = np.zeros(len(h) - width + 1, U64)
    for k in range(width):
        out = out * U64(0x9E3779B97F4A7C15) + mix(h[k : len(h) - width + 1 + k] + U64(k))
    return mix(out + U64(width))


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)


def held_out(doc_id: Column) -> Column:
    """crc32 of the id as text, modulo 5, is 0: rows that no model learns from."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0


def crc_ids(ids: np.ndarray) -> int:
    return zlib.crc32(np.ascontiguousarray(ids, "<u4").tobytes())


def bounded_sample(rows: DataFrame, bound: int, salt: int = 7) -> DataFrame:
    """About `bound` rows (never more than 1.3 times it), chosen by a hash of doc_id; all rows when there are fewer."""
    n = rows.select("doc_id").count()
    if n <= bound:
        return rows
    share = int(2**31 * bound / n)
    return rows.filter(F.pmod(F.xxhash64(F.col("doc_id"), F.lit(salt)), F.lit(2**31)) < share)


def bit_table(hashes: DataFrame, bits: int) -> np.ndarray:
    """2**bits bits, those of hashes(h) set, gathered as words that are merged before they reach the driver."""
    words = hashes.selectExpr("shiftright(h, 5) AS w", "shiftleft(1L, CAST(h & 31 AS int)) AS b").groupBy("w").agg(F.bit_or("b").alias("b")).toArrow()
    table = np.zeros(1 << (bits - 5), np.uint32)
    table[np.asarray(words["w"], np.int64)] = np.asarray(words["b"], np.int64).astype(np.uint32)
    return table


def bits_on(table: np.ndarray, at: np.ndarray) -> np.ndarray:
    return ((table[at >> 5] >> (at & 31).astype(np.uint32)) & 1).astype(bool)


def keep_hashed(rows: DataFrame, wanted: DataFrame, column: str = "doc_id", bits: int = 24, rest: bool = False) -> DataFrame:
    """Rows whose `column` may be among `wanted`: a bit table of fixed size (2**bits bits) spares a shuffle of the rest.

    Rows that only share a bit stay in, so an exact join must follow; `rest` gives the rows that do not stay.
    """
    h = F.pmod(F.xxhash64(column), F.lit(1 << bits))
    shared = rows.sparkSession.sparkContext.broadcast(bit_table(wanted.select(h.alias("h")), bits))
    names = rows.columns
    spare = spare_name(names, "h_")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = np.asarray(batch.column(spare), np.int64)
            yield batch.select(names).filter(pa.array(bits_on(shared.value, at) != rest))

    return rows.withColumn(spare, h).mapInArrow(run, rows.schema)
