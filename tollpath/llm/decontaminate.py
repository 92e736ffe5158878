"""Benchmark decontamination by template canonicalisation.

Numbers, names and units become typed placeholders, adjacent names or numbers
one together, so a re-parameterised question keeps its template.  Windows of
template words are hashed and looked up among the benchmark's; hits of an item
are gathered along a diagonal (same offset between document and item) and its
neighbours, as words may have come in or gone, and the slot values must map one
to one from item to document.  A document is contaminated when enough of some
item's windows are found so, or a passage of `RUN` words without a gap.  Windows
of the words as they stand are looked up too: template windows need `LITERALS`
words outside placeholders, which lists of values or names do not have.

The benchmark is taken in blocks of bounded bytes, each against all documents in
one pass without a shuffle; a larger benchmark means more blocks.

Edge cases: null and empty documents or items match nothing; items shorter than
a window are one window of their own length, items of fewer than `LEAST` words
match only their words as they stand (so an item of one word matches every text
that has it), items without a word match nothing; repeated rows get equal results; an empty table of either kind
gives no hits; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, by_bytes, mix, ngram_hashes, read_table, small_batches, text_bytes

WIDTH, LEAST, LITERALS = 8, 5, 4
COVER = 0.5
#: Words of a passage that counts whatever its share of the item; words that may come in or go between parts of an item.
RUN, SLIP = 20, 8
BLOCK_BYTES = 16 << 20
#: Unit words and signs that follow a number.
UNITS = frozenset(
    "mm cm m km in ft yd mi mg g kg lb lbs oz t ml l gal s sec secs second seconds min mins minute minutes h hr hrs hour hours day days week weeks month months year years % $ € £ usd eur dollar dollars euro euros cent cents kmh km/h mph °c °f percent meter meters metre metres kilometer kilometers kilometre kilometres mile miles gram grams kilogram kilograms liter liters litre litres tag tage stunde stunden jahr jahre jour jours heure heures an ans día días hora horas año años".split()
)
NUMBER = re.compile(r"[$€£]?[+-]?\d+([.,:/]\d+)*%?$")
STRIP = ".,;:!?\"'()[]{}<>«»“”„¿¡…|*#_`~"
NUM, NAME, UNIT = (U64(x) for x in (0x1111_0000_0000_0001, 0x2222_0000_0000_0002, 0x3333_0000_0000_0003))
#: Columns of the word table: literal hash, kind bits.
SKIP, IS_NUM, IS_CAP, IS_UNIT, ENDS = 1, 2, 4, 8, 16


class Canon:
    """Whole texts to template hashes and slot values, by way of remembered words."""

    def __init__(self, bound: int = 300_000):
        from xxhash import xxh3_64_intdigest

        self.digest, self.bound = xxh3_64_intdigest, bound
        self.row: dict[bytes, int] = {}
        self.hash, self.kind = np.zeros(0, U64), np.zeros(0, np.uint8)

    def _word(self, raw: bytes) -> tuple[int, int]:
        if raw == b"\0":
            return 0, SKIP | ENDS
        word = raw.decode("utf-8", "replace")
        core = word.strip(STRIP)
        ends = ENDS if word.rstrip("\"')]»”")[-1:] in (".", "!", "?", ":") else 0
        if not core:
            return 0, SKIP | ends
        low = core.lower()
        kind = IS_NUM if NUMBER.match(core) else 0
        kind |= IS_UNIT if low in UNITS else 0
        kind |= IS_CAP if core[0].isupper() else 0
        return self.digest(low.encode()), kind | ends

    def learn(self, bodies: list[bytes]) -> list[list[bytes]]:
        """Split texts into words and make all of them known at once."""
        if len(self.row) > self.bound:
            self.row, self.hash, self.kind = {}, np.zeros(0, U64), np.zeros(0, np.uint8)
        docs = [b.replace(b"\n", b" \0 ").split() for b in bodies]
        fresh = list({w for d in docs for w in d} - self.row.keys())
        if fresh:
            got = [self._word(w) for w in fresh]
            self.row.update(zip(fresh, range(len(self.row), len(self.row) + len(fresh))))
            self.hash = np.concatenate([self.hash, np.array([h for h, _ in got], U64)])
            self.kind = np.concatenate([self.kind, np.array([k for _, k in got], np.uint8)])
        return docs

    def of(self, docs: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Template hashes, slot values (0 marks a literal) and text numbers; then plain hashes and text numbers of the words of texts that `learn` has split."""
        sizes = np.fromiter(map(len, docs), np.int64, len(docs))
        index = np.fromiter((self.row[w] for d in docs for w in d), np.int64, int(sizes.sum()))
        h, kind, doc = self.hash[index], self.kind[index], np.repeat(np.arange(len(docs)), sizes)
        # A word opens a sentence when a sentence ended at or since the word before it.
        before = np.concatenate([[0], np.cumsum((kind & ENDS) > 0)])[:-1]
        keep = (kind & SKIP) == 0
        h, kind, before, doc = h[keep], kind[keep], before[keep], doc[keep]
        first = np.ones(len(h), bool)
        first[1:] = (before[1:] != before[:-1]) | (doc[1:] != doc[:-1])
        number = (kind & IS_NUM) > 0
        unit = np.zeros(len(h), bool)
        unit[1:] = number[:-1] & ((kind[1:] & IS_UNIT) > 0) & (doc[1:] == doc[:-1])
        name = ((kind & IS_CAP) > 0) & ~first & ~number & ~unit
        template = np.where(number, NUM, np.where(unit, UNIT, np.where(name, NAME, h)))
        # Adjacent names, or numbers, of a sentence are one placeholder, whose value is all of them in order.
        head = np.ones(len(h), bool)
        head[1:] = ~((name[1:] & name[:-1]) | (number[1:] & number[:-1])) | first[1:]
        at = np.flatnonzero(head)
        place = np.arange(len(h)) - at[np.cumsum(head) - 1]
        value = np.add.reduceat(mix(h + place.astype(U64)), at) if len(at) else h
        slot = np.where((number | unit | name)[at], value | U64(1), U64(0))
        return template[at], slot, doc[at], h, doc


def windows(template: np.ndarray, slot: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the windows with enough literals, and where they start."""
    if len(template) < width:
        return np.zeros(0, U64), np.zeros(0, np.int64)
    literal = np.concatenate([[0], np.cumsum(slot == 0)])
    at = np.flatnonzero(literal[width:] - literal[:-width] >= min(LITERALS, width - 1))
    return ngram_hashes(template, width)[at] + mix(np.full(1, width, U64)), at


def ends_of(h: np.ndarray, width: int) -> np.ndarray:
    """20 bits of the first and last word of each window."""
    return (mix(h[: len(h) - width + 1]) * U64(3) + h[width - 1 :]) >> U64(44)


def plain_windows(h: np.ndarray, at: np.ndarray, width: int) -> np.ndarray:
    """Hashes of the windows of plain words that start at `at`."""
    out = np.full(len(at), width, U64)
    for k in range(width):
        out = mix(out * U64(3) + h[at + k])
    return out


class BenchmarkBlock:
    """Window index of some items: sorted hashes with item number and position."""

    def __init__(self, items: list[tuple[int, str]]):
        canon = Canon()
        self.ids, self.slots, self.totals, self.widths, self.plain = [], [], [], [], []
        found: tuple[list, list] = ([], [])
        for item_id, text in items:
            template, slot, _, word, _ = canon.of(canon.learn([(text or "").encode()]))
            if not len(word):
                continue
            k, width = len(self.ids), min(WIDTH, len(template))
            h, start = windows(template, slot, width) if len(template) >= LEAST else (np.zeros(0, U64), np.zeros(0, np.int64))
            found[0].append((h, np.full(len(h), k), start))
            self.ids.append(item_id)
            self.slots.append(slot)
            self.totals.append(len(h))
            self.widths.append(width)
            self.plain.append(min(WIDTH, len(word)))
            start = np.arange(len(word) - self.plain[k] + 1)
            found[1].append((plain_windows(word, start, self.plain[k]), np.full(len(start), k), start, ends_of(word, self.plain[k])))
        self.marks = {w: np.zeros(1 << 20, bool) for w in set(self.plain)}
        for k, part in enumerate(found[1]):
            self.marks[self.plain[k]][part[3].astype(np.int64)] = True
        self.counts = [len(part[0]) for part in found[1]]
        self.used = sorted({w for w, n in zip(self.widths, self.totals) if n})
        self.template, self.literal = self._sorted(found[0]), self._sorted(found[1])

    @staticmethod
    def _sorted(parts: list[tuple]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Hashes in order, with item number and position."""
        if not parts:
            return np.zeros(0, U64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        hashes, item, at = (np.concatenate([p[c] for p in parts]) for c in range(3))
        order = np.argsort(hashes, kind="stable")
        return hashes[order], item[order], at[order]

    def _plain(self, word: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        """Hashes and starts of the plain windows whose ends some item has."""
        if len(word) < width:
            return np.zeros(0, U64), np.zeros(0, np.int64)
        at = np.flatnonzero(self.marks[width][ends_of(word, width).astype(np.int64)])
        return plain_windows(word, at, width), at

    def touched(self, template: np.ndarray, slot: np.ndarray, doc: np.ndarray, word: np.ndarray, of: np.ndarray) -> list[int]:
        """Numbers of the texts that share a window with some item."""
        out: set[int] = set()
        tries = [(self.template[0], *windows(template, slot, w), w, doc) for w in self.used]
        tries += [(self.literal[0], *self._plain(word, w), w, of) for w in self.marks]
        for have, h, at, width, text in tries:
            lo = np.minimum(np.searchsorted(have, h), len(have) - 1)
            hit = at[have[lo] == h]
            out.update(text[hit[text[hit] == text[hit + width - 1]]].tolist())
        return sorted(out)

    def matches(self, template: np.ndarray, slot: np.ndarray, word: np.ndarray, cover: float) -> list[tuple[int, int, bool]]:
        """(item_id, windows found, verbatim) of each item that a document holds enough of, by template or else as it stands."""
        out: dict[int, tuple[int, int, bool]] = {}
        ways = [(self.template, [windows(template, slot, w) for w in self.used], self.totals), (self.literal, [self._plain(word, w) for w in self.marks], self.counts)]
        for (have, item, at), tries, totals in ways:
            groups: dict[int, dict[int, set[int]]] = defaultdict(lambda: defaultdict(set))
            for h, start in tries:
                lo = np.searchsorted(have, h)
                for k in np.flatnonzero((lo < len(have)) & (have[np.minimum(lo, len(have) - 1)] == h)):
                    j = lo[k]
                    while j < len(have) and have[j] == h[k]:
                        groups[int(item[j])][int(start[k] - at[j])].add(int(at[j]))
                        j += 1
            for i in groups.keys() - out.keys():
                masked = totals is self.totals
                n, verbatim, run = self._best(self.slots[i] if masked else None, self.widths[i] if masked else self.plain[i], groups[i], slot)
                if n / totals[i] >= cover or run >= RUN:
                    out[i] = self.ids[i], n, verbatim
        return [out[i] for i in sorted(out)]

    @staticmethod
    def _best(own: np.ndarray | None, width: int, shifts: dict[int, set[int]], slot: np.ndarray) -> tuple[int, bool, int]:
        """Most consistent windows around one shift, whether they are verbatim, and the longest passage on one shift."""
        best, longest = (0, False), 0
        for middle in shifts:
            there, here, verbatim, good = {}, {}, True, set()
            for shift in sorted((x for x in range(middle - SLIP, middle + SLIP + 1) if x in shifts), key=lambda x: (abs(x - middle), x)):
                run, last = 0, None
                for p in sorted(shifts[shift] - good):  # windows in order; one whose slots contradict the mapping so far does not count
                    fresh = [(int(own[q]), int(slot[q + shift])) for q in range(p, p + width) if own is not None and own[q]]
                    if all(there.get(a, b) == b and here.get(b, a) == a for a, b in fresh):
                        there |= dict(fresh)
                        here |= {b: a for a, b in fresh}
                        good.add(p)
                        verbatim &= all(a == b for a, b in fresh)
                        run = run + 1 if p - 1 == last else width
                        last, longest = p, max(longest, run)
            if len(good) > best[0]:
                best = len(good), verbatim
        return *best, longest


def _scan(shared, cover: float, carry: bool = False):
    """Hits of one block added to what earlier blocks have found; `carry` hands the text on to the next one."""

    def run(batches: Iterator[pa.RecordBatch], canon: Canon | None = None) -> Iterator[pa.RecordBatch]:
        block, canon = shared.value, canon or Canon()
        for batch in by_bytes(batches):
            ids = batch.column("doc_id").to_pylist()
            had = batch.select(["n_windows", "items", "reparameterised"]).to_pylist() if "items" in batch.schema.names else [{}] * len(ids)
            rows = [(i, h.get("n_windows", 0), h.get("items", []), h.get("reparameterised", False)) for i, h in zip(ids, had)]
            template, slot, doc, word, of = canon.of(canon.learn(batch.column("body").to_pylist()))
            edge, edges = (np.searchsorted(x, np.arange(len(ids) + 1)) for x in (doc, of))
            for k in block.touched(template, slot, doc, word, of):
                span = slice(edge[k], edge[k + 1])
                if got := block.matches(template[span], slot[span], word[edges[k] : edges[k + 1]], cover):
                    rows[k] = (ids[k], rows[k][1] + sum(m[1] for m in got), [*rows[k][2], *(m[0] for m in got)], rows[k][3] or any(not m[2] for m in got))
            types = [pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.bool_()]
            out = [pa.array(c, t) for c, t in zip(zip(*rows), types)]
            yield pa.RecordBatch.from_arrays(out + [batch.column("body")] * carry, names=["doc_id", "n_windows", "items", "reparameterised"] + ["body"] * carry)

    return run


def _blocks(benchmark: DataFrame, limit: int) -> Iterator[BenchmarkBlock]:
    size = benchmark.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    many = max(1, -(-int(size) // limit))
    for k in range(many):
        rows = benchmark.filter(F.pmod(F.xxhash64("item_id"), F.lit(many)) == k).select("item_id", "text").collect()  # about `limit` bytes
        yield BenchmarkBlock(sorted((r["item_id"], r["text"]) for r in rows if r["item_id"] is not None and r["text"]))


def find_contamination(docs: DataFrame, benchmark: DataFrame, cover: float = COVER, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, n_windows, items, reparameterised, contaminated for every document."""
    sc = docs.sparkSession.sparkContext
    schema = "doc_id long, n_windows long, items array<long>, reparameterised boolean"
    blocks = [sc.broadcast(b) for b in _blocks(benchmark, block_bytes)]
    out = text_bytes(docs)
    for k, block in enumerate(blocks):  # row by row through all blocks: no shuffle, and repeated rows stay rows
        carry = k + 1 < len(blocks)
        out = out.mapInArrow(_scan(block, cover, carry), schema + ", body binary" * carry)
    return out.withColumn("contaminated", F.size("items") > 0)


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_contamination(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Contaminated documents go; the rest keep all their columns."""
    sc = docs.sparkSession.sparkContext
    small_batches(spark)
    for block in _blocks(read_table(spark, sf_dir, "benchmark"), BLOCK_BYTES):
        scan = _scan(sc.broadcast(block), COVER)

        def keep(batches: Iterator[pa.RecordBatch], scan=scan) -> Iterator[pa.RecordBatch]:
            canon = Canon()
            for batch in batches:
                for part in by_bytes(iter([batch]), "text"):
                    body = part.column("text").cast(pa.binary()).fill_null(b"")
                    ids = pa.array(range(part.num_rows), pa.int64())
                    got = [x for out in scan(iter([pa.RecordBatch.from_arrays([ids, body], names=["doc_id", "body"])]), canon) for x in out.column("items").to_pylist()]
                    yield part.filter(pa.array([not x for x in got], pa.bool_()))

        docs = docs.mapInArrow(keep, docs.schema)
    return docs
