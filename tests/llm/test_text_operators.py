"""Text operators against brute force, round trips and the edge cases their docstrings state."""

import base64
import hashlib
import math
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from tollpath.llm import line_dedup, registry
from tollpath.llm.decontaminate import find_contamination
from tollpath.llm.language import LanguageModel, identify, language_stage, train
from tollpath.llm.line_dedup import HASH_BITS, line_dedup_stage, postings, removed_lines
from tollpath.llm.near_dup import near_dup_stage, near_duplicates
from tollpath.llm.packing import pack, plan_runs, token_pieces, vocabulary_path
from tollpath.llm.quality import fit_label_model, score_quality
from tollpath.llm.repeats import cut_repeats, phrase_suffix_array
from tollpath.llm.token_store import decode_block, encode_block, read_tokens, write_tokens
from tollpath.llm.toxicity import score_toxicity
from tollpath.llm.toxicity import train as train_toxicity
from tollpath.llm.warc import plan_records, read_warc, write_warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, body string, rep string"


@pytest.fixture(scope="module")
def sample(spark, sf_small):
    return spark.read.parquet(f"{sf_small}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and white-space texts, repeated rows, ties, and columns with names the operators use inside."""
    rng = random.Random(4)
    words = [f"w{i}" for i in range(400)]
    long = " ".join(rng.choice(words) for _ in range(30_000))
    base = [rng.choice(words) for _ in range(200)]
    near = base[:100] + ["changed"] + base[101:]
    rows = [(0, None), (1, ""), (2, " \n\t "), (3, "one"), (4, "one"), (5, "\n".join([" ".join(base)] * 2)), (6, "\n".join([" ".join(near)] * 2)), (7, long), (8, long), (8, long), (9, "a b c d e f g h i j")]
    return spark.createDataFrame([(i, t, None if i % 2 else "en", None, 0, "x", None) for i, t in rows], SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def sets_of(docs, width):
    out = {}
    for r in docs.select("doc_id", "text").collect():
        w = (r["text"] or "").encode().lower().split()
        out[r["doc_id"]] = frozenset(tuple(w[k : k + width]) for k in range(len(w) - width + 1)) if len(w) >= width else frozenset([tuple(w)] if w else [])
    return out


def brute_components(sets, percent):
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(i for i in sets if sets[i])
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in sets}


@pytest.mark.parametrize("which", ["sample", "odd", "none"])
@pytest.mark.parametrize("width,percent", [(3, 85), (5, 80)])
def test_near_duplicates_equal_brute_force(request, which, width, percent):
    docs = request.getfixturevalue(which)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in near_duplicates(docs, width, percent).collect()}
    sets = sets_of(docs, width)
    want = brute_components(sets, percent)
    assert got == {i: (len(sets[i]), want[i], want[i] == i) for i in sets}


def test_near_duplicates_when_mates_of_a_bucket_are_not_all_alike(spark):
    """A chain of texts in which neighbours match and ends do not, beside a text that shares much but not enough."""
    rng = random.Random(9)
    text = [f"v{rng.randrange(10**6)}" for _ in range(300)]
    rows = []
    for k in range(40):
        text = text.copy()
        for _ in range(3):
            text[rng.randrange(300)] = f"u{rng.randrange(10**6)}"
        rows.append((k, " ".join(text)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    sets = sets_of(docs, 3)
    want = brute_components(sets, 85)
    assert {r["doc_id"]: r["component_id"] for r in near_duplicates(docs, 3, 85).collect()} == want


def brute_lines(docs):
    seen, out = [], set()
    lines = [(r["doc_id"], k, frozenset(x.split())) for r in docs.select("doc_id", "text").collect() for k, x in enumerate((r["text"] or "").encode().lower().split(b"\n"))]
    for i, k, s in sorted((x for x in lines if x[2]), key=lambda x: x[:2]):
        if any(10 * len(s & t) >= 8 * len(s | t) for t in seen):
            out.add((i, k))
        seen.append(s)
    return out


def test_line_dedup_equals_brute_force(spark, sample):
    docs = sample.limit(150)
    docs = spark.createDataFrame(docs.collect(), docs.schema)
    _, gone = removed_lines(docs)
    assert {tuple(r) for r in gone.collect()} == brute_lines(docs)


def test_line_dedup_with_many_near_copies_of_a_line(spark):
    rng = random.Random(2)
    base = [f"b{k}" for k in range(40)]
    lines = []
    for _ in range(600):
        x = base.copy()
        for _ in range(rng.randrange(4)):
            x[rng.randrange(40)] = f"z{rng.randrange(50)}"
        lines.append(" ".join(x))
    docs = spark.createDataFrame([(k, "\n".join(lines[k * 20 : k * 20 + 20])) for k in range(30)], "doc_id long, text string")
    _, gone = removed_lines(docs)
    assert {tuple(r) for r in gone.collect()} == brute_lines(docs)


def test_line_dedup_tries_every_line_of_a_key_without_listing_pairs(spark, monkeypatch):
    """Lines that are close to many and match few: links stay below one a line, steps and blocks cut a key anywhere."""
    rng = random.Random(6)
    base = [f"b{k}" for k in range(30)]
    lines = []
    for k in range(900):
        x = base.copy()
        for _ in range(rng.choice([2, 3, 3, 4, 4])):
            x[rng.randrange(30)] = f"z{rng.randrange(400)}"
        lines.append(" ".join(x))
    docs = spark.createDataFrame([(k, "\n".join(lines[k * 20 : k * 20 + 20])) for k in range(45)], "doc_id long, text string")
    want = brute_lines(docs)
    for chunk, rare, askers in ((1 << 15, 1024, 1 << 16), (64, 4, 1 << 16), (64, 4, 7)):
        monkeypatch.setattr(line_dedup, "CHUNK", chunk)
        monkeypatch.setattr(line_dedup, "RARE", rare)
        monkeypatch.setattr(line_dedup, "ASKERS", askers)
        _, _, links = line_dedup.line_links(docs)
        links = links.collect()
        assert len(links) == len({(r["xd"], r["xl"]) for r in links}) <= 900
        assert {tuple(r) for r in line_dedup.removed_lines(docs)[1].collect()} == want


def test_line_dedup_moves_no_text_and_only_sets_that_may_match(spark, monkeypatch):
    """Sets are taken where texts are read, and a line that asks again brings those it may match, not all of its key."""
    rng = random.Random(8)
    lines = [" ".join(["common", *(f"w{rng.randrange(40)}" for _ in range(12))]) for _ in range(400)]
    docs = spark.createDataFrame([(k, "\n".join(lines[k * 20 : k * 20 + 20])) for k in range(20)], "doc_id long, text string")
    made, keep = [], line_dedup.materialize

    def spy(df, name):
        made.append((name, df._jdf.queryExecution().executedPlan().toString(), keep(df, name)))
        return made[-1][2]

    monkeypatch.setattr(line_dedup, "materialize", spy)
    assert {tuple(r) for r in removed_lines(docs)[1].collect()} == brute_lines(docs)
    sets = [(plan, df.count()) for name, plan, df in made if name == "sets"]
    assert sets and all("Exchange" not in plan for plan, _ in sets)
    assert all(n < 200 for _, n in sets[1:])


@pytest.mark.parametrize("files", [1, 3])
def test_line_classes_stand_under_their_first_line_in_any_order(spark, tmp_path, files):
    rng = random.Random(11)
    words = [f"v{i}" for i in range(300)]
    rows, want = [], set()
    for k in range(0, 300, 3):  # a line, a near copy, the line again: the last two go
        base = rng.sample(words, 12)
        near = base[:-1] + ["other"]
        rows += [(k, " ".join(base)), (k + 1, " ".join(near)), (k + 2, " ".join(base))]
        want |= {(k + 1, 0), (k + 2, 0)}
    rng.shuffle(rows)
    rows.sort(key=lambda r: r[0] % 3 != 2)
    spark.createDataFrame(rows, "doc_id long, text string").repartition(files).write.parquet(f"{tmp_path}/docs")
    read = spark.read.parquet(f"{tmp_path}/docs").coalesce(1)
    for docs in (read, spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)):
        _, gone = removed_lines(docs)
        assert {tuple(r) for r in gone.collect()} == want


@pytest.mark.parametrize("rare_share", [0.0, 0.1, 0.3])
def test_matching_lines_share_a_posting_whatever_words_are_common(rare_share):
    rng = random.Random(5)
    rank = {w: (20 if rng.random() < rare_share else 120) for w in range(3_000)}
    sets = []
    for n in (4, 5, 6, 8, 9, 12, 20, 33, 64, 150, 400):
        for _ in range(12):
            x = rng.sample(range(3_000), n)
            sets.append(set(x))
            for _ in range(6):
                y = set(rng.sample(x, n - rng.randrange(1 + n // 9))) | set(rng.sample(range(3_000), rng.randrange(1 + n // 9)))
                sets.append(y)
    codes = [np.sort(np.array([rank[w] << HASH_BITS | w * 7919 for w in x], np.uint64)) for x in sets]
    n = np.array([len(c) for c in codes])
    keys, line, _ = postings(np.concatenate(codes), np.repeat(np.arange(len(n)), n), n, 80)
    per = [set(keys[line == k].tolist()) for k in range(len(n))]
    matches = 0
    for i, x in enumerate(sets):
        for j in range(i):
            if x != sets[j] and 10 * len(x & sets[j]) >= 8 * len(x | sets[j]):
                matches += 1
                assert per[i] & per[j]
    assert matches > 200


def test_postings_are_linear_in_a_line():
    code = np.sort(np.array([120 << HASH_BITS | w * 7919 for w in range(20_000)], np.uint64))
    keys, _, _ = postings(code, np.zeros(20_000, np.int64), np.array([20_000]), 80)
    assert 4_000 < len(keys) < 20_000


def test_line_dedup_of_a_very_long_line_and_rows_without_an_id(spark):
    rng = random.Random(6)
    long = [f"w{rng.randrange(10**6)}" for _ in range(20_000)]
    near = [f"x{k}" if k % 20 == 0 else w for k, w in enumerate(long)]
    rows = [(9, " ".join(near)), (3, " ".join(long)), (None, "p q r s t u"), (4, "p q r s t u v"), (None, "k l m n o")]
    docs = spark.createDataFrame([(i, t, 1, "a", "b") for i, t in rows], "doc_id long, text string, removed_ int, h_ string, id_ string").repartition(3)
    out = {(r["doc_id"], r["text"]) for r in line_dedup_stage(spark, docs, "").collect()}
    assert out == {(3, " ".join(long)), (None, "p q r s t u"), (4, "p q r s t u v"), (None, "k l m n o")}


def test_line_stage_on_odd_rows(odd, none, spark):
    out = {r["doc_id"]: r["text"] for r in line_dedup_stage(spark, odd, "").collect()}
    assert out[0] is None and out[1] == "" and out[2] == " \n\t " and out[3] == "one"
    assert 4 not in out  # nothing is left of a repeated text
    assert "\n" not in out[5] and 6 not in out
    assert line_dedup_stage(spark, none, "").count() == 0
    assert line_dedup_stage(spark, odd, "").columns == odd.columns


def brute_cut(texts, length):
    from collections import Counter

    count = Counter(b[i : i + length] for b in texts for i in range(len(b) - length + 1))
    out = []
    for b in texts:
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - length + 1):
            if count[b[i : i + length]] > 1:
                gone[i : i + length] = True
        kept = np.frombuffer(b, np.uint8)[~gone].tobytes()
        spans = int((np.diff(np.r_[0, gone.astype(int)]) == 1).sum())
        out.append((len(b), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest()))
    return out


def test_repeats_equal_brute_force(spark):
    rng = random.Random(5)
    texts = []
    pool = ["".join(rng.choice("abcdefgh ") for _ in range(rng.randrange(10, 200))) for _ in range(12)]
    for _ in range(40):
        texts.append("".join(rng.choice(pool) for _ in range(rng.randrange(0, 9))))
    texts += ["a" * 500, "ab" * 300, "é" * 150 + "x", ""]
    docs = spark.createDataFrame([(k, t or None) for k, t in enumerate(texts)], "doc_id long, text string")
    for length, window in ((60, 24), (200, 80)):
        got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in cut_repeats(docs, length, window).collect()}
        assert [got[k] for k in range(len(texts))] == brute_cut([t.encode() for t in texts], length)


def test_repeats_on_odd_rows(odd, none):
    got = {r["doc_id"]: r for r in cut_repeats(odd).collect()}
    assert got[0]["n_bytes"] == 0 and got[1]["kept_sha256"] == hashlib.sha256(b"").hexdigest()
    assert got[7]["n_removed"] == got[7]["n_bytes"] == got[8]["n_removed"]
    assert cut_repeats(none).count() == 0


def test_suffix_array_of_dictionary_and_parse():
    rng = random.Random(1)
    for _ in range(50):
        texts = [bytes(rng.choice(b"abc") for _ in range(rng.randrange(80))) for _ in range(3)]
        whole = b"".join(t + b"\x01" for t in texts) + b"\x00"
        assert phrase_suffix_array(texts).tolist() == sorted(range(len(whole)), key=lambda i: whole[i:])


@pytest.mark.parametrize("which", ["sample", "odd", "none"])
def test_packing_is_whole_and_gapless(request, spark, which):
    docs = request.getfixturevalue(which)
    tok = Tokenizer.from_file(vocabulary_path("byte_bpe_50k.json"))
    rows = pack(token_pieces(docs, vocabulary_path("byte_bpe_50k.json"))).collect()
    by, sequences = {}, {}
    for r in rows:
        by.setdefault(r["doc_id"], set()).add((r["piece"], r["start"], r["length"], r["ids_crc32"]))
        sequences.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    total = 0
    for r in docs.select("doc_id", "text").distinct().collect():
        ids = np.array([*tok.encode(r["text"] or "", add_special_tokens=False).ids, 0], "<u4")
        pieces = sorted(by[r["doc_id"]])
        assert sum(p[2] for p in pieces) == len(ids) and all(p[2] == 2048 for p in pieces[1:])
        for _, start, length, crc in pieces:
            assert crc == zlib.crc32(ids[start : start + length].tobytes())
        total += len(ids)
    for places in sequences.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 2048
    assert len(sequences) <= 1.03 * total / 2048 + 1 if which == "sample" else True


def test_plan_uses_every_piece_once():
    from collections import Counter

    rng = np.random.default_rng(0)
    for many in (1, 7, 500, 20_000):
        counts = Counter(np.clip(rng.lognormal(6, 1.2, many).astype(int) + 1, 1, 2048).tolist())
        got = Counter()
        for lengths, times in plan_runs(counts):
            assert sum(lengths) <= 2048
            for n in lengths:
                got[n] += times
        assert got == counts


def test_language_on_held_out_rows_and_mixtures(spark, sample, odd, none):
    model = train(sample)
    got = identify(sample, model).join(sample, "doc_id").filter(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0)
    assert got.filter("lang = lang_pred").count() >= 0.97 * got.count()
    by = {r["lang"]: r["text"] for r in sample.groupBy("lang").agg(F.max_by("text", "n_chars").alias("text")).collect()}
    mixed = " ".join(by["de"].split()[:300] + by["es"].split()[:100])
    r = identify(spark.createDataFrame([(1, mixed)], "doc_id long, text string"), model).first()
    assert r["lang_pred"] == "de" and set(r["langs"]) >= {"de", "es"} and 0.6 < r["score"] < 0.9
    rows = {r["doc_id"]: r["lang_pred"] for r in identify(odd, model).collect()}
    assert rows[0] == rows[1] == rows[2] == "und" and rows[3] != "und"
    assert identify(none, model).count() == 0
    assert {r["lang_pred"] for r in identify(odd, LanguageModel.fit([])).collect()} == {"und"}
    assert language_stage(spark, sample, "").columns == sample.columns
    assert {0, 1, 2}.isdisjoint({r["doc_id"] for r in language_stage(spark, odd, "").collect()})


def test_toxicity_learns_marked_words(spark, none):
    rng = random.Random(8)
    rows, labels = [], []
    for i in range(400):
        words = [f"k{rng.randrange(300)}" for _ in range(60)]
        bad = i % 3 == 0
        if bad:
            words[rng.randrange(60)] = "grumbel" + rng.choice(["a", "bo", "ci"])
        rows.append((i, " ".join(words), "en"))
        labels.append((i, int(bad)))
    docs = spark.createDataFrame([*rows, (900, None, None), (901, "", "en")], "doc_id long, text string, lang string")
    model = train_toxicity(docs, spark.createDataFrame(labels, "doc_id long, toxic int"))
    got = {r["doc_id"]: r for r in score_toxicity(docs, model).collect()}
    held = [i for i in range(400) if zlib.crc32(str(i).encode()) % 5 == 0]
    assert sum(got[i]["predicted"] == labels[i][1] for i in held) >= 0.95 * len(held)
    assert got[900]["score"] == got[901]["score"] < 0.5 and all(0 <= r["score"] <= 1 for r in got.values())
    assert score_toxicity(none, model).count() == 0


def test_warc_round_trip(spark, tmp_path):
    pages = spark.createDataFrame([(1, "http://a", "x"), (2, "http://b", "y\r\n\r\nWARC/1.1\r\nfake"), (5, None, "x"), (6, "u\r\nv", None), (7, "z", ""), (9, "é", "ü" * 5000)], "page_id long, url string, html string")
    folder = f"file://{tmp_path}/w"
    write_warc(plan_records(pages), folder)
    got = {r["record_id"]: r for r in read_warc(spark, folder).collect()}
    assert len(got) == 6
    assert got["<urn:page:1>"]["record_type"] == "revisit" and got["<urn:page:1>"]["refers_to"] == "<urn:page:5>"
    assert bytes(got["<urn:page:9>"]["payload"]).decode() == "ü" * 5000
    assert got["<urn:page:9>"]["payload_digest"] == base64.b32encode(hashlib.sha1(("ü" * 5000).encode()).digest()).decode()
    assert got["<urn:page:6>"]["record_type"] == "revisit" and got["<urn:page:7>"]["payload_bytes"] == 0
    assert read_warc(spark, folder, record_types="revisit").count() == 2
    assert {r["payload"] for r in read_warc(spark, folder, payload=False).collect()} == {None}
    for size in (64, 700, 10**9):
        assert spark.read.format("warc").option("splitBytes", size).load(folder).count() == 6
    assert plan_records(pages, min_bytes=1).filter("refers_to is not null").count() == 1
    write_warc(plan_records(pages.limit(0)), folder + "0")
    assert read_warc(spark, folder + "0").count() == 0


def test_decontamination_and_slots(spark, odd, none):
    items = [(1, "A train leaves Oslo at 12 km per hour and meets Anna after 30 days near the old river bridge today"), (2, "short one"), (3, None)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    texts = [
        (1, "noise words here. A train leaves Oslo at 12 km per hour and meets Anna after 30 days near the old river bridge today and on"),
        (2, "A train leaves Bergen at 17 km per hour and meets Paul after 45 days near the old river bridge today"),
        (3, "clean words about a river and a bridge that no train ever leaves"),
        (4, None),
    ]
    got = {r["doc_id"]: r for r in find_contamination(spark.createDataFrame(texts, "doc_id long, text string"), bench).collect()}
    assert got[1]["contaminated"] and not got[1]["reparameterised"]
    assert got[2]["contaminated"] and got[2]["reparameterised"]
    assert not got[3]["contaminated"] and not got[4]["contaminated"]
    blocks = {r["doc_id"]: sorted(r["items"]) for r in find_contamination(spark.createDataFrame(texts, "doc_id long, text string"), bench, block_bytes=40).collect()}
    assert blocks == {i: sorted(r["items"]) for i, r in got.items()}
    assert find_contamination(odd, bench.limit(0)).filter("contaminated").count() == 0
    assert find_contamination(none, bench).count() == 0


def test_decontamination_finds_changed_and_partial_copies(spark):
    rng = random.Random(5)
    words = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(400)]
    a, b = words[:59], words[60:80]
    named = "a train leaves the city of Oslo and meets the other train of Anna near the old bridge at noon".split()
    items = [(1, " ".join(a)), (2, " ".join(named)), (3, " ".join(b))]
    two = " ".join(named).replace("Oslo", "New York City").replace("Anna", "Mary Ann Smith")
    noise = words[100:]
    docs = [
        (1, " ".join(noise[:50] + a[:30] + ["inserted"] + a[30:])),
        (2, " ".join(noise[50:90] + a[:29] + a[30:] + noise[90:99])),
        (3, two),
        (4, " ".join(noise[100:140] + a[20:45] + noise[140:180])),
        (5, " ".join(noise[180:220] + a[20:32] + noise[220:260])),
        (6, " ".join(noise[:40])),
    ]
    got = find_contamination(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {r["doc_id"]: (r["items"], r["reparameterised"]) for r in got.collect()} == {1: ([1], False), 2: ([1], False), 3: ([2], True), 4: ([1], False), 5: ([], False), 6: ([], False)}


def test_decontamination_keeps_every_row_whatever_the_blocks(spark):
    rng = random.Random(8)
    words = [f"word{i}" for i in range(500)]
    items = [(k, " ".join(rng.choice(words) for _ in range(40))) for k in range(6)]
    docs = [(1, items[0][1]), (1, items[0][1]), (2, f"{items[3][1]} and then {items[5][1]}"), (None, items[2][1]), (3, " ".join(rng.choice(words) for _ in range(90))), (4, None)]
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    rows = [sorted((str(r["doc_id"]), r["n_windows"], tuple(sorted(r["items"])), r["contaminated"]) for r in find_contamination(d, b, block_bytes=size).collect()) for size in (1 << 24, 300)]
    assert rows[0] == rows[1] and len(rows[0]) == 6
    assert [(r[0], r[2]) for r in rows[0]] == [("1", (0,)), ("1", (0,)), ("2", (3, 5)), ("3", ()), ("4", ()), ("None", (2,))]
    # Brute force over the words as they stand: a document is hit by the items of which it holds most windows of eight words.
    grams = lambda t: {tuple(t.split()[k : k + 8]) for k in range(len(t.split()) - 7)}
    for (_, text), (_, _, hit, _) in zip(sorted(docs, key=lambda x: (str(x[0]), x[1] or "")), rows[0]):
        assert hit == tuple(k for k, t in items if text and 2 * len(grams(t) & grams(text)) >= len(grams(t)))


def test_decontamination_finds_verbatim_items_without_a_template(spark):
    values = "x 12 kg 13 kg 15 kg 18 kg 21 kg 25 kg 30 kg 36 kg 44 kg"
    names = "says Anna Bert Carl Dora Emil Fritz Gerd Hans Ida Karl Lena"
    items = [(1, values), (2, names), (3, "zig zag"), (4, "quux"), (5, " \n ")]
    docs = [(1, f"some words {values} and more"), (2, f"some words {names}\nand more"), (3, "a zig zag line"), (4, "zig and zag apart, quuxes"), (5, "quux"), (6, values.replace("1", "7")), (7, "")]
    got = find_contamination(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {r["doc_id"]: r["items"] for r in got.collect()} == {1: [1], 2: [2], 3: [3], 4: [], 5: [4], 6: [], 7: []}


def test_quality_counts_and_votes(spark, sample, odd, none):
    got = {r["doc_id"]: r for r in score_quality(sample).collect()}
    for r in sample.collect():
        t = r["text"] or ""
        w = t.encode().split()
        lines = [x for x in t.split("\n") if x.encode().split()]
        grams = [tuple(w[k : k + 8]) for k in range(len(w) - 7)]
        from collections import Counter

        many = Counter(grams)
        covered = {j for k, g in enumerate(grams) if many[g] > 1 for j in range(k, k + 8)}
        want = (len(w), sum(len(x.decode()) for x in w), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered))
        g = got[r["doc_id"]]
        assert (g["n_words"], g["word_chars"], g["n_symbols"], g["n_dup_lines"], g["n_repeat_words"]) == want
    assert sum(r["kept"] for r in got.values()) > 0.6 * len(got)
    assert all(r["base_failed"] and not r["kept"] for r in score_quality(odd).filter("doc_id < 5").collect())
    assert score_quality(none).count() == 0


def test_label_model_trusts_accurate_rules():
    rng = np.random.default_rng(3)
    truth = rng.random(5000) < 0.8
    acc = (0.95, 0.9, 0.85, 0.55)
    votes = np.stack([np.where(rng.random(5000) < a, truth, ~truth) * 2 - 1 for a in acc], 1)
    patterns, where, counts = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    posterior = fit_label_model(patterns, counts.astype(float))[where.ravel()]
    assert ((posterior >= 0.5) == truth).mean() > 0.95


def test_token_blocks_round_trip():
    rng = np.random.default_rng(0)
    for ids in ([], [0], [1 << 62, 5, (1 << 60) - 1, 0, 0, 7], [0] * 1000, rng.integers(0, 49408, 70000), rng.integers(0, 2**63, 500, dtype=np.uint64), [0] * 239 + [1] + [0] * 121):
        a = np.array(ids, np.uint64)
        assert (decode_block(encode_block(a)) == a).all()


@pytest.mark.parametrize("which", ["sample", "odd"])
def test_token_files_hold_every_text(request, spark, tmp_path, which):
    docs = request.getfixturevalue(which).dropDuplicates(["doc_id"])
    path = vocabulary_path("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    got = {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in read_tokens(write_tokens(docs, f"file://{tmp_path}/t", path)).collect()}
    start, want = 0, {}
    for r in docs.orderBy("doc_id").collect():
        ids = [*tok.encode(r["text"] or "", add_special_tokens=False).ids, 2]
        want[r["doc_id"]] = (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert got == want


def test_token_files_keep_null_ids(spark, tmp_path):
    docs = spark.createDataFrame([(3, "three words here"), (None, "no id"), (-1, None), (None, ""), (0, "zero")], "doc_id long, text string")
    got = read_tokens(write_tokens(docs, f"file://{tmp_path}/t", vocabulary_path("word_bpe_49k.json"))).orderBy("start").collect()
    assert [r["doc_id"] for r in got] == [None, None, -1, 0, 3]
    assert [r["start"] for r in got] == [sum(x["n_tokens"] for x in got[:k]) for k in range(5)]


def test_token_files_of_nothing(spark, none, tmp_path):
    assert read_tokens(write_tokens(none, f"file://{tmp_path}/t", vocabulary_path("word_bpe_49k.json"))).count() == 0


def test_pipeline_keeps_what_brute_force_keeps(spark, sf_small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf_small}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language_id", "line_dedup", "near_dedup", "decontaminate", "pack"]
    a = language_stage(spark, docs, sf_small)
    b = line_dedup_stage(spark, a, sf_small)
    gone = brute_lines(a)
    for r in b.collect():
        text = next(x["text"] for x in a.filter(F.col("doc_id") == r["doc_id"]).collect()) if r["doc_id"] < 5 else None
        if text is not None:
            assert r["text"] == "\n".join(x for k, x in enumerate(text.split("\n")) if (r["doc_id"], k) not in gone)
    want = brute_components(sets_of(b, 5), 80)
    assert {r["doc_id"] for r in near_dup_stage(spark, b, sf_small).collect()} == {i for i in want if want[i] == i}
    assert corpus_pipeline.run(spark, sf_small).count() > 0


def test_every_operator_is_registered():
    assert [n.split("_")[0] for n in registry.queries()] == [f"op{k}" for k in range(1, 11)]
    assert math.isfinite(len(registry.oracle_sql()))
