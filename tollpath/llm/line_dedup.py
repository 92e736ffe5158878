"""Line deduplication: an exact set-similarity join over the lines of a corpus.

A line is the set of its lower-cased words.  Equal sets collapse to a class that
its first line (by doc_id, line number) stands for.  Words are ordered by rarity,
taken from a fixed-size counting sketch of the whole corpus, ties by hash.  Two
lines at the threshold share a word of their prefixes.  A line posts each rare
word of its prefix alone.  If its prefix reaches into its common words and no
rare word is shared, the pair's few differences fall among the common words
alone; they are dealt by hash over more parts than there can be differences, so
a part of at least two words is left whole on both sides, and the line posts as
many such parts as that takes.  So lists stay short at any scale and postings
are linear in a line's words.  Length, positional and parity filters (more bits for longer lines) thin the
candidates, full sets confirm the closest one; lines it does not match meet all
lines of their keys on full sets.  A line goes when an earlier line matches it.

Edge cases: lines without a word are never removed; lines of up to three words
match only equal sets; null and empty texts have no words; repeated rows count
as equal lines of one id (rows that share an id must share their text); rows
without an id have no place in the order and stay as they are; an empty table
gives an empty result; other columns, of any name, are ignored or, in the stage,
kept.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U64, bit_table, bits_on, by_bytes, keep_hashed, materialize, mix, read_table, signed, spare_name, text_bytes, words_of

#: Cells of the counting sketch, and the rows it travels in.
SKETCH = 1 << 22
SLICES = 16
#: Bits of a word in the order of rarity: its rank, then its hash.
RANK_BITS, HASH_BITS = 7, 44
#: A word that occurs more often is common; the bound on the list of a rare word.
RARE = 1024
#: Text bytes and lines of one numpy step.
STEP, BLOCK = 1 << 19, 1 << 13
#: Lines that a task remembers, to post equal ones once.
MEMORY = 100_000
#: Rows of one step of the candidate search.
CHUNK = 1 << 15
#: Pairs, and words of pairs, of one numpy step; lines of a key that ask in one task.
PAIRS, WORDS, ASKERS = 1 << 18, 1 << 20, 1 << 16
#: Bits of the table that tells which lines are wanted.
LINE_BITS = 26
WORD = U64((1 << RANK_BITS + HASH_BITS) - 1)
LINES = "doc_id long, line_no int, d1 long, d2 long, parity binary, n int, keys array<long>, places array<int>"
#: Parity bits of a line: 128, twice as many above the first of these sizes and four times above the second.
MORE_BITS = (96, 192)
#: Word counts and places are kept in 16 bits; a longer line passes the filters that need them.
MOST = (1 << 16) - 1


def rank_of(counts: np.ndarray) -> np.ndarray:
    """Eighths of the binary logarithm of a count: 0 for one occurrence."""
    return np.minimum(8 * np.log2(np.maximum(counts, 1)), (1 << RANK_BITS) - 1).astype(np.uint8)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total, held, many = np.zeros(SKETCH, np.uint32), [], 0

    def add() -> None:
        nonlocal held, many
        if held:
            cell, n = np.unique(np.concatenate(held), return_counts=True)
            total[cell] = np.minimum(total[cell] + n, 2**31)
        held, many = [], 0

    for batch in by_bytes(batches, limit=STEP):
        cells = (words_of(b"\n".join(batch.column("body").to_pylist()))[0] & U64(SKETCH - 1)).astype(np.uint32)
        held.append(cells)
        many += len(cells)
        if many > CHUNK * 16:
            add()
    add()
    parts = np.split(total.astype("<u4"), SLICES)
    yield pa.RecordBatch.from_arrays([pa.array(range(SLICES), pa.int32()), pa.array([zlib.compress(p.tobytes(), 1) for p in parts], pa.binary())], names=["slice", "counts"])


def _merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for k, code in zip(batch.column("slice").to_pylist(), batch.column("counts").to_pylist()):
            part = np.frombuffer(zlib.decompress(code), "<u4").astype(np.int64)
            total[k] = total[k] + part if k in total else part
    yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([zlib.compress(rank_of(v).tobytes(), 1) for v in total.values()], pa.binary())], names=["slice", "counts"])


def word_ranks(docs: DataFrame) -> np.ndarray:
    """Rarity of every word of every document, in a table of fixed size: one byte a cell."""
    parts = text_bytes(docs).mapInArrow(_count, "slice int, counts binary").repartition(SLICES, "slice").mapInArrow(_merge, "slice int, counts binary")
    out = np.zeros(SKETCH, np.uint8)
    for r in parts.collect():  # SLICES rows of fixed size
        out[r["slice"] * (SKETCH // SLICES) :][: SKETCH // SLICES] = np.frombuffer(zlib.decompress(r["counts"]), np.uint8)
    return out


def _flat(bodies: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes of all lines, the line each belongs to, and (text number, line number) of the lines."""
    whole = b"\n".join(bodies)
    breaks = np.flatnonzero(np.frombuffer(whole, np.uint8) == 10)
    hashes, start, _ = words_of(whole)
    many = np.array([b.count(b"\n") + 1 for b in bodies], np.int64)
    doc = np.repeat(np.arange(len(bodies)), many)
    return hashes, np.searchsorted(breaks, start), doc, np.arange(len(doc)) - np.repeat(np.cumsum(many) - many, many)


def size_classes(percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(largest size, most differences of two matching lines, parts) of each class: sizes that match meet in the larger one's class."""
    top = [8]
    while top[-1] <= MOST:
        top.append(max(top[-1] + 1, top[-1] * 100 // percent))
    top = np.array(top, np.int64)
    differ = (100 - percent) * 2 * top // (100 + percent)
    return top, differ, -(-5 * (differ + 1) // 4)


def part_keys(word: np.ndarray, line: np.ndarray, size: np.ndarray, rare: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """(key, line) of the parts that lines post whose prefix reaches their common words; word and line run over these words."""
    top, differ, parts = size_classes(percent)
    own = np.searchsorted(top, np.minimum(size, MOST))
    over = np.searchsorted(top, np.minimum(size * 100 // percent, MOST))
    keys, owner = [], []
    mixed = mix(word ^ U64(0x5851F42D4C957F2D))
    for kind, asked in ((own, size > 0), (over, over != own)):
        need = differ[kind] - rare + 1  # parts that must be whole in one of the two
        some = np.flatnonzero(asked & (need > 0))
        if not len(some):
            continue
        at = np.full(len(size), -1)
        at[some] = np.arange(len(some))
        mine = at[line] >= 0
        row, w = at[line[mine]], mixed[mine]
        k, need = parts[kind[some]], need[some]
        base = np.cumsum(k) - k
        slot = base[row] + (w >> U64(16)).astype(np.int64) % k[row]
        held = np.bincount(slot, minlength=int(k.sum()))
        content = np.zeros(len(held), U64)
        np.add.at(content, slot, w)
        of = np.repeat(np.arange(len(some)), k)
        strong = held >= 2
        before = np.cumsum(strong) - strong
        before -= before[base][of]
        enough = np.add.reduceat(strong.astype(np.int64), base) >= need
        post = np.flatnonzero(np.where(enough[of], strong & (before < need[of]), True))
        where = (kind[some][of[post]] << 32) + post - base[of[post]]
        keys.append(mix(content[post] + mix(where.astype(U64) + U64(0x1B873593))))
        owner.append(some[of[post]])
    return (np.concatenate(keys), np.concatenate(owner)) if keys else (np.zeros(0, U64), np.zeros(0, np.int64))


def postings(word: np.ndarray, line: np.ndarray, n: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(key, line, place) of the postings; word and line run over the distinct words of each line, rarest first."""
    start = np.cumsum(n) - n
    place = np.arange(len(word)) - start[line]
    reach = np.where(n > 3, n - -(-percent * n // 100) + 1, 0)
    rank = (word >> U64(HASH_BITS)).astype(np.int64)
    common = rank > int(rank_of(np.array([RARE]))[0])
    alone = np.flatnonzero((place < reach[line]) & ~common & (rank > 0))  # a word that occurs once is nobody else's
    rare = n - np.bincount(line[common], minlength=len(n))
    some = (rare < reach) & (n > 3)
    taken = np.flatnonzero(common & some[line])
    keys, owner = part_keys(word[taken], line[taken], np.where(some, n, 0), np.where(some, rare, 1 << 40), percent)
    return np.concatenate([mix(word[alone]), keys]), np.concatenate([line[alone], owner]), np.concatenate([place[alone], np.zeros(len(keys), np.int64)])


def parities(mixed: np.ndarray, line: np.ndarray, n: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Parity bits of the lines' words, 64 to a number, and how many numbers each line has.

    Bits that differ between two lines are a lower bound of their symmetric
    difference; more bits fold onto fewer, so lines of any two sizes compare.
    """
    spot = (mixed >> U64(55)).astype(np.int64)
    bit = U64(1) << (mixed >> U64(55) & U64(63))
    words = np.where(n <= MORE_BITS[0], 2, np.where(n <= MORE_BITS[1], 4, 8))
    base = np.cumsum(words) - words
    out = np.zeros(int(words.sum()), U64)
    odd = (spot >> 6) & 1 == 1
    short = np.flatnonzero(words == 2)
    for k in (0, 1):
        out[base[short] + k] = np.bitwise_xor.reduceat(np.where(odd == bool(k), bit, U64(0)), start)[short]
    long = np.flatnonzero(words[line] > 2)
    np.bitwise_xor.at(out, base[line[long]] + ((spot[long] >> 6) & (words[line[long]] - 1)), bit[long])
    return out, words


def binary_rows(flat: np.ndarray, words: np.ndarray) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum(8 * words)]).astype(np.int32)
    return pa.BinaryArray.from_buffers(pa.binary(), len(words), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(np.ascontiguousarray(flat).tobytes())])


def folded(column: pa.Array) -> list[np.ndarray]:
    """Parities of rows in 128, 256 and 512 bits; a row of fewer bits has zeros in the longer forms."""
    size = np.asarray(pc.binary_length(column)) // 8
    flat = np.frombuffer(b"".join(column.to_pylist()), U64)
    start = np.cumsum(size) - size
    out = [np.zeros((len(size), w), U64) for w in (2, 4, 8)]
    for level, w in enumerate((2, 4, 8)):
        rows = np.flatnonzero(size == w)
        part = flat[start[rows, None] + np.arange(w)]
        for k in range(level, -1, -1):
            out[k][rows] = part
            part = part[:, : part.shape[1] // 2] ^ part[:, part.shape[1] // 2 :]
    return out


def _unfolded(cols: dict[str, np.ndarray], rows: np.ndarray) -> pa.Array:
    """Parities of rows as they were before they were folded."""
    level = cols["level"][rows]
    words = 2 << level
    flat, base = np.zeros(int(words.sum()), U64), np.cumsum(words) - words
    for k, source in enumerate((np.stack([cols["left"], cols["right"]], axis=1), cols["parity1"], cols["parity2"])):
        at = np.flatnonzero(level == k)
        flat[base[at, None] + np.arange(2 << k)] = source[rows[at]]
    return binary_rows(flat, words)


def _lines(shared, percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: set[tuple[int, int]] = set()
        for batch in by_bytes(batches, limit=STEP):
            hashes, line, doc, number = _flat(batch.column("body").to_pylist())
            rank = shared.value[(hashes & U64(SKETCH - 1)).astype(np.int64)].astype(U64)
            full = rank << U64(HASH_BITS) | hashes >> U64(64 - HASH_BITS)
            cuts = np.searchsorted(line, np.arange(0, len(doc) + BLOCK, BLOCK))
            for b, (lo, hi) in enumerate(zip(cuts, cuts[1:])):
                if hi > lo:
                    at = slice(b * BLOCK, (b + 1) * BLOCK)
                    yield block(full[lo:hi], line[lo:hi] - b * BLOCK, batch.column("doc_id").take(pa.array(doc[at])), number[at], known)

    def block(full: np.ndarray, line: np.ndarray, ids: pa.Array, number: np.ndarray, known: set) -> pa.RecordBatch:
        both = np.sort(line.astype(U64) << U64(RANK_BITS + HASH_BITS) | full)
        both = both[np.r_[True, both[1:] != both[:-1]]]
        line, full = (both >> U64(RANK_BITS + HASH_BITS)).astype(np.int64), both & WORD
        some = np.unique(line)
        ids, number = ids.take(pa.array(some)), number[some]
        line = np.searchsorted(some, line)
        n = np.bincount(line)
        start = np.cumsum(n) - n
        mixed = mix(full)
        d1, d2 = np.add.reduceat(mixed, start), np.bitwise_xor.reduceat(mix(mixed + U64(7)), start)
        parity, words = parities(mixed, line, n, start)
        if len(known) > MEMORY:
            known.clear()
        fresh = np.zeros(len(n), bool)  # equal lines of a task post once
        for k, digest in enumerate(zip(d1.tolist(), d2.tolist())):
            if digest not in known:
                known.add(digest)
                fresh[k] = True
        mine = fresh[line]
        keys, owner, places = postings(full[mine], (np.cumsum(fresh) - 1)[line[mine]], n[fresh], percent)
        owner = np.flatnonzero(fresh)[owner]
        order = np.argsort(owner, kind="stable")
        offsets = np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=len(n)))]).astype(np.int32)
        return pa.RecordBatch.from_arrays(
            [
                ids, pa.array(number.astype(np.int32)), pa.array(signed(d1)), pa.array(signed(d2)), binary_rows(parity, words), pa.array(np.minimum(n, MOST).astype(np.int32)),
                pa.ListArray.from_arrays(pa.array(offsets), pa.array(signed(keys[order]))), pa.ListArray.from_arrays(pa.array(offsets), pa.array(places[order].astype(np.int32))),
            ],
            names=["doc_id", "line_no", "d1", "d2", "parity", "n", "keys", "places"],
        )

    return run


def _plausible(cols: dict[str, np.ndarray], a: np.ndarray, b: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Which pairs (a, b) of rows that share a key pass the length, positional and parity filters, and the odd bits of each."""
    n, m = cols["n"][a], cols["n"][b]
    some = np.flatnonzero((100 * np.minimum(n, m) >= percent * np.maximum(n, m)) | (n == MOST) | (m == MOST))
    a, b, n, m = a[some], b[some], n[some], m[some]
    long = (n == MOST) | (m == MOST)
    need = -(-percent * (n + m) // (100 + percent))
    # The fewest bits first, for all; then as many as both lines have.
    odd = np.bitwise_count(cols["left"][a] ^ cols["left"][b]).astype(np.int64) + np.bitwise_count(cols["right"][a] ^ cols["right"][b])
    i, j = cols["place"][a], cols["place"][b]
    ok = np.flatnonzero(((odd <= n + m - 2 * need) & (np.minimum(i, j) + np.minimum(n - i, m - j) >= need)) | long)
    some, odd = some[ok], odd[ok]
    level = np.minimum(cols["level"][a[ok]], cols["level"][b[ok]])
    if level.any():
        a, b, most, long = a[ok], b[ok], (n + m - 2 * need)[ok], long[ok]
        for k in (1, 2):
            at = np.flatnonzero(level == k)
            odd[at] = np.bitwise_count(cols[f"parity{k}"][a[at]] ^ cols[f"parity{k}"][b[at]]).sum(axis=1, dtype=np.int64)
        ok = np.flatnonzero((odd <= most) | long)
        some, odd = some[ok], odd[ok]
    return some, odd


def _posted(batch: pa.RecordBatch, *names: str) -> dict[str, np.ndarray]:
    """Columns of posted lines as arrays, with what the filters need."""
    meta = np.asarray(batch.column("meta"))
    few, *more = folded(batch.column("parity"))
    cols = {c: np.asarray(batch.column(c)) for c in names} | {"left": few[:, 0].copy(), "right": few[:, 1].copy()} | {f"parity{k}": x for k, x in enumerate(more, 1)}
    return cols | {"n": meta >> 16, "place": meta & MOST, "level": np.searchsorted(MORE_BITS, meta >> 16)}


def _candidates(percent: int, heads: int):
    """The earlier line that each line may match, for each of its keys, among rows sorted by key.

    A line is held against the first `heads` lines of each of its keys and takes
    the one whose parity is closest (the first that is close enough); where that
    leaves lines untried, `more` says so (with the line itself as its partner if
    it has none).  No more of a key is held.
    """

    def group(cols: dict[str, np.ndarray]) -> pa.RecordBatch:
        key, many = cols["key"], len(cols["key"])
        first = np.maximum.accumulate(np.where(np.r_[True, key[1:] != key[:-1]], np.arange(many), 0))
        got, best, which = np.zeros(many, np.int64), np.full(many, 1 << 20), np.arange(many)
        near = (100 - percent) * cols["n"] // (100 + percent)  # half of what may differ: such a partner will do
        rows, j = np.flatnonzero(cols["ask"]), 0
        while j < heads and len(rows := rows[(rows - first[rows] > j) & (best[rows] > near[rows])]):
            ok, odd = _plausible(cols, rows, first[rows] + j, percent)
            x = rows[ok]
            got[x] += 1
            closer = odd < best[x]
            best[x[closer]], which[x[closer]] = odd[closer], first[x[closer]] + j
            j += 1
        untried = cols["ask"] & ((np.arange(many) - first > heads) | (got > 1) | (best <= near))
        x = np.flatnonzero((got > 0) | untried)
        return pa.RecordBatch.from_arrays([pa.array(cols[c][k]) for k in (x, which[x]) for c in ("doc_id", "line_no")] + [pa.array(untried[x]), pa.array(key[x]), pa.array(np.where(got[x] > 0, best[x], 0))], names=["xd", "xl", "yd", "yl", "more", "key", "odd"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict[str, np.ndarray]] = []
        size = 0

        def step(last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held, size
            cols = {c: np.concatenate([h[c] for h in held]) for c in held[0]}
            cut = len(cols["key"]) if last else int(np.searchsorted(cols["key"], cols["key"][-1]))
            if cut == 0:  # one key fills the step: its rows are done but for the heads that later rows need
                yield group(cols)
                held = [{c: v[: heads + 1] for c, v in cols.items()}]
                held[0]["ask"] = np.zeros(len(held[0]["key"]), bool)
            else:
                yield group({c: v[:cut] for c, v in cols.items()})
                held = [{c: v[cut:] for c, v in cols.items()}]
            size = 0

        for batch in batches:
            cols = _posted(batch, "key", "doc_id", "line_no", "ask")
            held.append(cols)
            size += len(cols["key"])
            if size >= CHUNK:
                yield from step(False)
        if held and sum(len(h["key"]) for h in held):
            yield from step(True)

    return run


def _picked(cols: dict[str, np.ndarray], rows: np.ndarray) -> dict[str, np.ndarray]:
    """Some rows; `words`, where there are any, holds the rows' sets one after another, `size` their lengths."""
    if "words" not in cols:
        return {c: v[rows] for c, v in cols.items()}
    size = cols["size"]
    part = size[rows]
    at = np.arange(int(part.sum())) + np.repeat((np.cumsum(size) - size)[rows] - (np.cumsum(part) - part), part)
    return {c: v[at] if c == "words" else v[rows] for c, v in cols.items()}


def _matching(cols: dict[str, np.ndarray], a: np.ndarray, b: np.ndarray, percent: int) -> np.ndarray:
    """Which pairs (a, b) of rows match, on their full sets."""
    size, good = cols["size"], np.zeros(len(a), bool)
    start, total = np.cumsum(size) - size, np.cumsum(size[a] + size[b])
    cuts = np.unique(np.r_[0, np.searchsorted(total, np.arange(WORDS, total[-1], WORDS)) + 1, len(a)]) if len(a) else []
    for lo, hi in zip(cuts, cuts[1:]):
        x, y = a[lo:hi], b[lo:hi]
        both = np.concatenate([x, y])
        many = size[both]
        pair = np.repeat(np.tile(np.arange(hi - lo), 2), many)
        at = np.arange(len(pair)) + np.repeat(start[both] - (np.cumsum(many) - many), many)
        word = cols["words"][at] ^ mix(pair.astype(U64) + U64(1))  # words of different pairs stay apart
        order = np.argsort(word)
        twice = np.flatnonzero(word[order[1:]] == word[order[:-1]])
        common = np.bincount(pair[order[twice]], minlength=hi - lo)
        good[lo:hi] = 100 * common >= percent * (size[x] + size[y] - common)
    return good


def _groups(cols: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """For each row where the rows that it may meet begin and end: those of its key and block.

    Lines held from an earlier step lead the first group and have met one another.
    """
    fresh = np.flatnonzero(np.r_[True, (cols["key"][1:] != cols["key"][:-1]) | (cols["block"][1:] != cols["block"][:-1])])
    ends = np.append(fresh[1:], len(cols["key"]))
    of = np.repeat(np.arange(len(fresh)), ends - fresh)
    return np.where(cols["old"], int(cols["old"].sum()), fresh[of]), ends[of]


def _earlier(cols: dict[str, np.ndarray], some: np.ndarray, first: np.ndarray, width: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (a, b) of some rows a with the earlier lines among `width` rows from `first` on."""
    a = np.repeat(some, width)
    b = np.arange(len(a)) + np.repeat(first - (np.cumsum(width) - width), width)
    before = (cols["doc_id"][b] < cols["doc_id"][a]) | ((cols["doc_id"][b] == cols["doc_id"][a]) & (cols["line_no"][b] < cols["line_no"][a]))
    return a[before], b[before]


def _stepwise(batches: Iterator[pa.RecordBatch], column: str, load, group) -> Iterator[pa.RecordBatch]:
    """What `group` finds among whole groups of rows sorted by key and block, asking lines first.

    Of a group that fills a step only those rows are held that `group` asks for.
    """
    held: list[dict[str, np.ndarray]] = []
    size = 0

    def step(last: bool) -> Iterator[pa.RecordBatch]:
        nonlocal held, size
        cols = {c: np.concatenate([h[c] for h in held]) for c in held[0]}
        other = np.flatnonzero((cols["key"] != cols["key"][-1]) | (cols["block"] != cols["block"][-1]))
        cut = len(cols["key"]) if last else int(other[-1]) + 1 if len(other) else 0
        found, wait = group(_picked(cols, np.arange(cut)) if cut else cols)
        yield found
        if cut:
            held = [_picked(cols, np.arange(cut, len(cols["key"])))]
        else:
            held = [_picked(cols, np.flatnonzero(wait))]
            held[0]["old"][:] = True
        size = 0

    for batch in by_bytes(batches, column):
        cols = _posted(batch, "key", "block", "doc_id", "line_no", "ask")
        cols |= {"asks": cols["ask"].copy(), "ask": cols["ask"].copy(), "old": np.zeros(len(cols["key"]), bool), **load(batch)}
        held.append(cols)
        size += len(cols["key"])
        if size >= CHUNK:
            yield from step(False)
    if held and sum(len(h["key"]) for h in held):
        yield from step(True)


def _possible(percent: int):
    """The rows of each key that some pair of an asking line and an earlier line needs, by the filters; sorted by key and block, asking lines first.

    The others need not bring their sets.  Rows are marked, not paired, so none comes twice.
    """

    def group(cols: dict[str, np.ndarray]) -> tuple[pa.RecordBatch, np.ndarray]:
        begin, end = _groups(cols)
        hit, rows, done, wide = cols["sent"].copy(), np.flatnonzero(cols["ask"]), 0, 64
        while len(rows := rows[begin[rows] + done < end[rows]]):
            for some in np.array_split(rows, -(-len(rows) * wide // PAIRS)):
                a, b = _earlier(cols, some, begin[some] + done, np.minimum(end[some] - begin[some] - done, wide))
                new = ~(hit[a] & hit[b])
                a, b = a[new], b[new]
                ok, _ = _plausible(cols, a, b, percent)
                hit[a[ok]] = hit[b[ok]] = True
            done, wide = done + wide, min(wide * 4, CHUNK)
        x = np.flatnonzero(hit & ~cols["sent"])
        cols["sent"] = hit
        meta = cols["n"][x] << 16 | cols["place"][x]
        same = [pa.array(cols[c][x]) for c in ("key", "block", "ask", "doc_id", "line_no")]
        return pa.RecordBatch.from_arrays([*same, _unfolded(cols, x), pa.array(meta)], names=["key", "block", "ask", "doc_id", "line_no", "parity", "meta"]), cols["ask"]

    return lambda batches: _stepwise(batches, "parity", lambda batch: {"sent": np.zeros(batch.num_rows, bool)}, group)


def _partners(percent: int):
    """An earlier line that each asking line matches, if there is one; rows sorted by key and block, asking lines first.

    All lines of a key are tried, on full sets where the filters let a pair pass,
    until one matches.  Of a key that fills a step the asking lines alone are held.
    """

    def load(batch: pa.RecordBatch) -> dict[str, np.ndarray]:
        packed = batch.column("packed")
        return {"size": np.asarray(pc.binary_length(packed)).astype(np.int64) // 8, "words": np.frombuffer(b"".join(packed.to_pylist()), U64)}

    def group(cols: dict[str, np.ndarray]) -> tuple[pa.RecordBatch, np.ndarray]:
        begin, end = _groups(cols)
        partner = np.full(len(begin), -1)
        rows, done, wide = np.flatnonzero(cols["ask"]), 0, 64
        while len(rows := rows[(partner[rows] < 0) & (begin[rows] + done < end[rows])]):
            for some in np.array_split(rows, -(-len(rows) * wide // PAIRS)):
                a, b = _earlier(cols, some, begin[some] + done, np.minimum(end[some] - begin[some] - done, wide))
                ok, _ = _plausible(cols, a, b, percent)
                a, b = a[ok], b[ok]
                good = _matching(cols, a, b, percent)
                partner[a[good]] = b[good]
            done, wide = done + wide, min(wide * 4, CHUNK)
        x, matched = np.flatnonzero(partner >= 0), partner >= 0
        cols["ask"] = cols["ask"] & ~matched
        found = pa.RecordBatch.from_arrays([pa.array(cols[c][k]) for k in (x, partner[x]) for c in ("doc_id", "line_no")], names=["xd", "xl", "yd", "yl"])
        return found, cols["asks"] & (~matched | cols["asks"][-1])  # those that have a match are held while lines that ask may come

    return lambda batches: _stepwise(batches, "packed", load, group)


def _spots(ids: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    """Where a line (its document's id, its number) stands in a table of LINE_BITS bits."""
    return (mix(ids.astype(np.int64).view(U64) ^ mix(numbers.astype(U64) + U64(1))) >> U64(64 - LINE_BITS)).astype(np.int64)


def _line_spots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array(_spots(*(np.asarray(batch.column(c)) for c in ("doc_id", "line_no"))))], names=["h"])


def _line_sets(shared):
    """Sorted word hashes of the lines that may be wanted, where they are read: no text is moved."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches, limit=STEP):
            bodies = batch.column("body").to_pylist()
            whole = b"\n".join(bodies)
            breaks = np.flatnonzero(np.frombuffer(whole, np.uint8) == 10)
            many = np.array([b.count(b"\n") + 1 for b in bodies], np.int64)
            ids, numbers = np.repeat(np.asarray(batch.column("doc_id")), many), np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
            at = np.flatnonzero(bits_on(shared.value, _spots(ids, numbers)))
            cuts = np.r_[-1, breaks, len(whole)]
            hashes, line, *_ = _flat([b"\n".join(whole[lo:hi] for lo, hi in zip(cuts[at] + 1, cuts[at + 1]))])
            if len(hashes):
                order = np.lexsort((hashes, line))
                hashes, line = hashes[order], line[order]
                new = np.r_[True, (hashes[1:] != hashes[:-1]) | (line[1:] != line[:-1])]
                hashes, line = hashes[new], line[new]
                some, size = np.unique(line, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(ids[at[some]], pa.int64()), pa.array(numbers[at[some]].astype(np.int32)), binary_rows(hashes, size)], names=["doc_id", "line_no", "words"])

    return run


def _confirm(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("xw").to_pylist() + batch.column("yw").to_pylist()
            cols = {"words": np.frombuffer(b"".join(texts), U64), "size": np.array([len(t) for t in texts], np.int64) // 8}
            at = np.arange(batch.num_rows)
            yield batch.select(["xd", "xl", "yd", "yl"]).filter(pa.array(_matching(cols, at, at + batch.num_rows, percent)))

    return run


def posts_under(posted: DataFrame, keys: DataFrame, bits: int = 24) -> DataFrame:
    """Postings of posted lines whose key may be among keys(key): most lines are passed by before they are unfolded."""
    shared = posted.sparkSession.sparkContext.broadcast(bit_table(keys.select(F.pmod("key", F.lit(1 << bits)).alias("h")), bits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("keys")
            flat, size = np.asarray(lists.flatten()), np.asarray(pc.list_value_length(lists))
            at = np.flatnonzero(bits_on(shared.value, flat & ((1 << bits) - 1)))
            line = np.repeat(np.arange(len(size)), size)[at]
            place = np.minimum(np.asarray(batch.column("places").flatten())[at], MOST)
            meta = np.asarray(batch.column("n")).astype(np.int64)[line] * 65536 + place
            same = [batch.column(c).take(pa.array(line)) for c in ("doc_id", "line_no", "parity")]
            yield pa.RecordBatch.from_arrays([pa.array(flat[at]), *same, pa.array(meta)], names=["key", "doc_id", "line_no", "parity", "meta"])

    return posted.mapInArrow(run, "key long, doc_id long, line_no int, parity binary, meta long")


def line_links(docs: DataFrame, percent: int = 80) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(lines, first line of each class of equal lines with its count, class firsts that an earlier line matches)."""
    sc = docs.sparkSession.sparkContext
    docs = docs.filter(F.col("doc_id").isNotNull()).select("doc_id", "text")
    lines = materialize(text_bytes(docs).mapInArrow(_lines(sc.broadcast(word_ranks(docs)), percent), LINES), "lines")
    firsts = materialize(lines.groupBy("d1", "d2").agg(F.min(F.struct("doc_id", "line_no")).alias("f"), F.count("*").alias("copies")).filter("copies > 1").select("d1", "d2", "f"), "firsts")
    # A class stands under its first line of the corpus, whichever of its lines a task read first.
    keyed = lines.filter(F.size("keys") > 0)
    moved = keep_hashed(keyed, firsts, "d1").join(firsts, ["d1", "d2"], "left").dropDuplicates(["d1", "d2"]).withColumn("f", F.coalesce("f", F.struct("doc_id", "line_no")))
    moved = moved.select("f.doc_id", "f.line_no", "parity", "n", "keys", "places")
    posted = materialize(keep_hashed(keyed, firsts, "d1", rest=True).select(*moved.columns).union(moved), "posted")  # a line of a class of one is its first
    meta = (F.col("n").cast("long") * 65536 + F.least(F.col("k.places"), F.lit(MOST))).alias("meta")
    every = posted.select("doc_id", "line_no", "parity", "n", F.explode(F.arrays_zip("keys", "places")).alias("k")).select(F.col("k.keys").alias("key"), "doc_id", "line_no", "parity", meta)
    pair, line = ["xd", "xl", "yd", "yl"], ["xd", "xl"]

    def sets_of(ends: DataFrame) -> DataFrame:
        shared = sc.broadcast(bit_table(ends.mapInArrow(_line_spots, "h long"), LINE_BITS))
        sets = materialize(text_bytes(docs).mapInArrow(_line_sets(shared), "doc_id long, line_no int, words binary"), "sets")
        return sets.dropDuplicates(["doc_id", "line_no"])  # of repeated rows

    def confirmed(tried: DataFrame) -> DataFrame:
        sets = sets_of(tried.select(F.col("xd").alias("doc_id"), F.col("xl").alias("line_no")).union(tried.select("yd", "yl")))
        full = tried.join(sets.select(F.col("doc_id").alias("xd"), F.col("line_no").alias("xl"), F.col("words").alias("xw")), line).join(sets.select(F.col("doc_id").alias("yd"), F.col("line_no").alias("yl"), F.col("words").alias("yw")), ["yd", "yl"])
        return materialize(full.select(*pair, "xw", "yw").mapInArrow(_confirm(percent), "xd long, xl int, yd long, yl int"), "links")

    # The closest partner of each line is tried first; most lines that match at all match it.
    sorted_posts = every.withColumn("ask", F.lit(True)).repartition("key").sortWithinPartitions("key", "doc_id", "line_no")
    rows = materialize(sorted_posts.mapInArrow(_candidates(percent, RARE), "xd long, xl int, yd long, yl int, more boolean, key long, odd long"), "met")
    tried = rows.filter("xd <> yd OR xl <> yl").groupBy(*line).agg(F.min_by(F.struct("yd", "yl"), F.struct("odd", "yd", "yl")).alias("y"))
    tried = materialize(tried.select(*line, "y.yd", "y.yl"), "tried")
    found = confirmed(tried)
    # Lines with no match so far ask under their keys that hold other partners; those they may match bring their full sets.
    first = tried.select(*line, F.col("yd").alias("td"), F.col("yl").alias("tl"))
    left = rows.join(found.select(*line), line, "left_anti").join(first, line, "left").filter("more OR NOT (yd <=> td AND yl <=> tl)")
    again = materialize(left.select(F.col("xd").alias("doc_id"), F.col("xl").alias("line_no"), "key").distinct(), "again")
    if again.isEmpty():
        return lines, firsts, found
    asked = again.groupBy("key").agg(F.ceil(F.count("*") / ASKERS).cast("int").alias("blocks"))
    posts = posts_under(posted, again).join(asked, "key").join(again.withColumn("ask", F.lit(True)), ["doc_id", "line_no", "key"], "left").na.fill(False, ["ask"])
    posts = posts.withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    posts = posts.withColumn("ask", F.col("ask") & (F.pmod(F.xxhash64("doc_id", "line_no"), "blocks") == F.col("block"))).select("key", "block", "ask", "doc_id", "line_no", "parity", "meta")
    # Lines that no asking line may match by the filters bring no sets.
    posts = posts.repartition("key", "block").sortWithinPartitions("key", "block", F.desc("ask"))
    posts = materialize(posts.mapInArrow(_possible(percent), "key long, block int, ask boolean, doc_id long, line_no int, parity binary, meta long"), "posts")
    full = posts.join(sets_of(posts.select("doc_id", "line_no")), ["doc_id", "line_no"])
    full = full.select("key", "block", "ask", "doc_id", "line_no", "parity", "meta", F.col("words").alias("packed"))
    more = full.repartition("key", "block").sortWithinPartitions("key", "block", F.desc("ask")).mapInArrow(_partners(percent), "xd long, xl int, yd long, yl int")
    return lines, firsts, found.union(materialize(more.dropDuplicates(line), "links"))


def removed_lines(docs: DataFrame, percent: int = 80) -> tuple[DataFrame, DataFrame]:
    """(lines with their classes, doc_id and line_no of every line that goes)."""
    lines, firsts, links = line_links(docs, percent)
    copies = firsts.select("d1", "d2", F.col("f.doc_id").alias("fd"), F.col("f.line_no").alias("fl"))
    later = keep_hashed(lines.select("doc_id", "line_no", "d1", "d2"), copies, "d1").join(copies, ["d1", "d2"]).filter("doc_id <> fd or line_no <> fl").select("doc_id", "line_no")
    return lines, later.union(links.select("xd", "xl")).distinct()


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    lines, gone = removed_lines(docs)
    per = gone.groupBy("doc_id").agg(F.array_sort(F.collect_list("line_no")).alias("removed"))
    many = lines.groupBy("doc_id").agg(F.countDistinct("line_no").alias("n_lines"))
    out = docs.select("doc_id").join(many, "doc_id", "left").join(per, "doc_id", "left")
    removed = F.coalesce("removed", F.array().cast("array<int>"))
    return out.select("doc_id", F.coalesce("n_lines", F.lit(0)).alias("n_lines"), F.size(removed).cast("long").alias("n_removed"), F.array_join(removed, ",").alias("removed"))


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the later of matching lines from every text; a document left without a word goes."""
    _, gone = removed_lines(docs)
    names, schema = docs.columns, docs.schema
    spare = spare_name(names, "removed_")
    per = gone.groupBy("doc_id").agg(F.collect_list("line_no").alias(spare))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, keep = [], []
            gone = batch.column(spare).to_pylist()
            for text, removed in zip(batch.column("text").to_pylist(), gone):
                if removed:
                    out = set(removed)
                    text = "\n".join(x for k, x in enumerate(text.split("\n")) if k not in out)
                keep.append(not removed or bool(text.strip()))
                texts.append(text)
            cols = dict(zip(batch.schema.names, batch.columns))
            cols["text"] = pa.array(texts, pa.string())
            if "n_chars" in cols:
                cols["n_chars"] = pa.array([len(t) if r and t is not None else c for t, r, c in zip(texts, gone, cols["n_chars"].to_pylist())], cols["n_chars"].type)
            yield pa.RecordBatch.from_arrays([cols[n] for n in names], names=names).filter(pa.array(keep, pa.bool_()))

    return docs.join(per, "doc_id", "left").select(*names, spare).mapInArrow(cut, schema)
