"""Token ids in a word-aligned binary format (Simple-8b).

Every 64-bit word holds a 4-bit selector and 60 bits of payload: how many ids of
which width.  A file is a sequence of blocks of at most `BLOCK` ids, written in
ascending doc_id order, followed by the document table and the block offsets,
so any block decodes on its own with a few vectorised steps.  An id of 60 bits
or more is escaped: its word is all ones and the id itself follows raw; each
block lists its escapes.

Files are written to a temporary name and renamed, so a repeated task replaces
its file by an equal one.

Edge cases: null and empty texts hold only the end id; null ids come first, and
the file tells how many they are; ties in doc_id stay neighbours; an empty table writes no file and gives an empty result; other
columns are ignored.
"""

from __future__ import annotations

import os
import struct
import uuid
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, by_bytes, crc_ids, fresh_path, read_table, text_bytes, words_of
from .packing import vocabulary_path

END_ID = 2
BLOCK = 1 << 16
MAGIC = b"S8BTOK02"
#: Fixed values of the format: (ids, bits) of selectors 0 to 15; width 0 stands for a run of zeros.
SELECTORS = ((240, 0), (120, 0), (60, 1), (30, 2), (20, 3), (15, 4), (12, 5), (10, 6), (8, 7), (7, 8), (6, 10), (5, 12), (4, 15), (3, 20), (2, 30), (1, 60))
ESCAPE = (1 << 60) - 1


def encode_block(ids: np.ndarray) -> bytes:
    """Word-aligned code of one block: counts, words, escape positions."""
    ids = np.asarray(ids, U64)
    n = len(ids)
    big = np.flatnonzero(ids >= U64(ESCAPE))
    width = np.zeros(n, np.int64)
    for bits in sorted({w for _, w in SELECTORS}, reverse=True):
        width[ids < U64(1 << bits)] = bits
    width[big] = 60
    choice = np.full(n, 15, np.int64)
    for s in range(14, -1, -1):  # the last that fits wins: the most ids per word
        count, bits = SELECTORS[s]
        bad = np.concatenate([[-1], np.flatnonzero(width > bits), [n + 240]])  # zeros may follow the last id
        room = np.diff(bad) - count
        some = np.flatnonzero(room > 0)
        size = np.minimum(room[some], n - bad[some] - 1)
        ends = np.cumsum(size)
        choice[np.repeat(bad[some] + 1 - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)] = s
    step = np.array([c for c, _ in SELECTORS])[choice].tolist()
    at, i = [], 0
    while i < n:
        at.append(i)
        i += step[i]
    at = np.array(at, np.int64)
    picked = choice[at]
    padded = np.concatenate([ids, np.zeros(240, U64)])
    words = picked.astype(U64) << U64(60)
    for s, (count, bits) in enumerate(SELECTORS):
        mine = np.flatnonzero(picked == s)
        if bits and len(mine):
            part = padded[at[mine, None] + np.arange(count)]
            if count == 1:
                part = np.minimum(part, U64(ESCAPE))
            words[mine] |= np.bitwise_or.reduce(part << (np.arange(count, dtype=U64) * U64(bits)), axis=1)
    escapes = np.searchsorted(at, big)
    words = np.insert(words, escapes + 1, ids[big])
    marks = (escapes + np.arange(len(escapes))).astype("<u4")
    return struct.pack("<III", n, len(words), len(marks)) + words.astype("<u8").tobytes() + marks.tobytes()


def decode_block(code: bytes | memoryview) -> np.ndarray:
    n, many, odd = struct.unpack_from("<III", code)
    words = np.frombuffer(code, "<u8", many, 12)
    marks = np.frombuffer(code, "<u4", odd, 12 + 8 * many).astype(np.int64)
    raw = words[marks + 1]
    words = np.delete(words, marks + 1)
    picked = (words >> U64(60)).astype(np.int64)
    size = np.array([c for c, _ in SELECTORS])[picked]
    start = np.cumsum(size) - size
    out = np.zeros(int(size.sum()), U64)
    for s, (count, bits) in enumerate(SELECTORS):
        mine = np.flatnonzero(picked == s)
        if bits and len(mine):
            part = (words[mine, None] >> (np.arange(count, dtype=U64) * U64(bits))) & U64((1 << bits) - 1)
            out[start[mine, None] + np.arange(count)] = part
    if odd:
        out[start[marks - np.arange(odd)]] = raw
    return out[:n]


class WordIds:
    """ids of whole texts by way of their words, the runs between ASCII white space; words met once go when the memory is full.

    Words are known by a 64-bit hash of their bytes, so that no object per word
    is made; `bound` of them collide with a probability below 1e-7.
    """

    def __init__(self, path: str, bound: int = 800_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.bound = Tokenizer.from_file(path), bound
        self.known, self.row = np.zeros(0, U64), np.zeros(0, np.int64)  # hashes in order, and where each word's ids are
        self.ids, self.start, self.size, self.uses = np.zeros(0, np.uint32), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def _gather(self, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of some known words in a row, and where each word's end."""
        size = self.size[index]
        ends = np.cumsum(size)
        return self.ids[np.repeat(self.start[index] - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)], ends

    def _forget(self) -> None:
        keep = self.uses > 1
        keep = np.flatnonzero(keep) if keep.sum() < self.bound // 2 else np.zeros(0, np.int64)
        place = np.full(len(self.uses), -1)
        place[keep] = np.arange(len(keep))
        stay = place[self.row] >= 0
        self.known, self.row = self.known[stay], place[self.row[stay]]
        self.ids, ends = self._gather(keep)
        self.size = self.size[keep]
        self.start, self.uses = ends - self.size, np.zeros(len(keep), np.int64)

    def _learn(self, fresh: list[str], hashes: np.ndarray) -> None:
        found = [e.ids for e in self.tokenizer.encode_batch_fast(fresh, add_special_tokens=False)]
        size = np.fromiter(map(len, found), np.int64, len(found))
        self.known, self.row = np.concatenate([self.known, hashes]), np.concatenate([self.row, len(self.size) + np.arange(len(fresh))])
        order = np.argsort(self.known, kind="stable")
        self.known, self.row = self.known[order], self.row[order]
        self.start = np.concatenate([self.start, len(self.ids) + np.cumsum(size) - size])
        self.ids = np.concatenate([self.ids, np.fromiter(chain.from_iterable(found), np.uint32, int(size.sum()))])
        self.size, self.uses = np.concatenate([self.size, size]), np.concatenate([self.uses, np.zeros(len(fresh), np.int64)])

    def _missing(self, hashes: np.ndarray) -> np.ndarray:
        if not len(self.known):
            return np.arange(len(hashes))
        return np.flatnonzero(self.known[np.minimum(np.searchsorted(self.known, hashes), len(self.known) - 1)] != hashes)

    def encode(self, bodies: list[bytes]) -> list[np.ndarray]:
        """One array of ids per text; equal to encoding the whole text, as no token crosses white space."""
        if len(self.known) > self.bound:
            self._forget()
        whole = b"\n".join(bodies)
        hashes, start, end = words_of(whole, lower=False)
        names, first, inverse = np.unique(hashes, return_index=True, return_inverse=True)
        if len(fresh := self._missing(names)):
            at = zip(start[first[fresh]].tolist(), end[first[fresh]].tolist())
            self._learn([whole[a:b].decode("utf-8", "replace") for a, b in at], names[fresh])
        index = self.row[np.searchsorted(self.known, names)][inverse]
        self.uses += np.bincount(index, minlength=len(self.uses))
        flat, ends = self._gather(index)
        begins = np.cumsum([0, *(len(b) + 1 for b in bodies)])  # where each text starts
        cuts = np.concatenate([[0], ends])[np.searchsorted(start, begins)]
        return [flat[a:b] for a, b in zip(cuts, cuts[1:])]


@lru_cache(maxsize=1)
def known_words(path: str) -> WordIds:
    """One memory of words per worker process, for all its tasks."""
    return WordIds(path)


def _open(uri: str):
    """(filesystem, path) of a file or a folder in the shared store."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (fs.LocalFileSystem(), uri)


def _writer(folder: str, path: str, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, where = _open(folder)
        part = TaskContext.get().partitionId()
        name, temporary = f"{where}/tokens-{part:08d}.s8b", f"{where}/.{uuid.uuid4().hex}"
        words = known_words(path)
        docs, sizes, offsets, held, waiting, sink, at = [], [], [], [], 0, None, 0

        def flush(least: int) -> None:
            nonlocal held, waiting, at
            ids = np.concatenate(held) if held else np.zeros(0, np.uint32)
            while len(ids) >= max(1, least):
                code = encode_block(ids[:BLOCK])
                offsets.append(at)
                sink.write(code)
                at += len(code)
                ids = ids[BLOCK:]
            held, waiting = [ids], len(ids)

        for batch in by_bytes(batches):
            if sink is None:
                store.create_dir(where, recursive=True)
                sink = store.open_output_stream(temporary)
                at = sink.write(MAGIC)
            docs += batch.column("doc_id").to_pylist()
            for ids in words.encode(batch.column("body").to_pylist()):
                held += [ids, np.array([end_id], np.uint32)]
                sizes.append(len(ids) + 1)
                waiting += len(ids) + 1
            if waiting >= BLOCK:
                flush(BLOCK)
        if sink is not None:
            flush(1)
            table = np.array([d or 0 for d in docs], "<i8").tobytes() + np.array(sizes, "<i8").tobytes() + np.array(offsets, "<i8").tobytes()
            sink.write(table + struct.pack("<QQQQ", docs.count(None), len(docs), len(offsets), at))
            sink.close()
            store.move(temporary, name)
            yield pa.RecordBatch.from_pylist([{"file": f"{folder}/tokens-{part:08d}.s8b", "part": part, "n_docs": len(docs), "n_ids": int(sum(sizes))}], schema=pa.schema([("file", pa.string()), ("part", pa.int64()), ("n_docs", pa.int64()), ("n_ids", pa.int64())]))

    return run


def write_tokens(docs: DataFrame, folder: str, path: str, end_id: int = END_ID) -> DataFrame:
    """Write the ids of all documents in ascending doc_id order; returns the manifest, one row per file in order."""
    ordered = text_bytes(docs).repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    rows = ordered.mapInArrow(_writer(folder, path, end_id), "file string, part long, n_docs long, n_ids long").collect()  # one row per file
    start, manifest = 0, []
    for r in sorted(rows, key=lambda r: r["part"]):
        manifest.append((r["file"], start, r["n_docs"], r["n_ids"]))
        start += r["n_ids"]
    return docs.sparkSession.createDataFrame(manifest, "file string, start long, n_docs long, n_ids long")


def read_file(uri: str) -> Iterator[tuple[list[int], list[np.ndarray]]]:
    """(doc_ids, their ids) of a file, block by block; a document across blocks comes with its last one."""
    store, where = _open(uri)
    with store.open_input_file(where) as f:
        end = f.size()
        f.seek(end - 32)
        nulls, n, blocks, table = struct.unpack("<QQQQ", f.read(32))
        f.seek(table)
        raw = np.frombuffer(f.read(8 * (2 * n + blocks)), "<i8")
        docs, ends, offsets = raw[:n], np.cumsum(raw[n : 2 * n]), np.append(raw[2 * n :], table)
        begin, done, rest = 0, 0, np.zeros(0, U64)
        for lo, hi in zip(offsets[:-1], offsets[1:]):
            f.seek(int(lo))
            rest = np.concatenate([rest, decode_block(f.read(int(hi - lo)))])
            upto = int(np.searchsorted(ends, begin + len(rest), "right"))
            cuts = ends[done:upto] - begin
            yield [None if k < nulls else d for k, d in enumerate(docs[done:upto].tolist(), done)], [rest[a:b] for a, b in zip([0, *cuts[:-1]], cuts)]
            if upto > done:
                rest, begin, done = rest[cuts[-1] :], int(ends[upto - 1]), upto


def read_tokens(manifest: DataFrame) -> DataFrame:
    """Per document what the files hold: its place in the whole stream, its count and its checksum."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                at = r["start"]
                for docs, parts in read_file(r["file"]):
                    size = np.array([len(p) for p in parts], np.int64)
                    begin = at + np.cumsum(size) - size
                    at += int(size.sum())
                    yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(begin), pa.array(size), pa.array([crc_ids(p) for p in parts], pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    spark = manifest.sparkSession
    files = max(1, manifest.count())
    return manifest.select("file", "start").repartition(min(files, 10_000), "file").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op10_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_tokens(write_tokens(read_table(spark, sf_dir, "documents"), fresh_path(spark, "tokens"), vocabulary_path("word_bpe_49k.json")))
