import io
import math
import random
import textwrap
import tracemalloc
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from provtrail.llm import bpe, language, lm, near_dup, quality, queries, sharding, token_files
from provtrail.llm.common import alnum_words
from provtrail.llm.decontaminate import contained_items, item_sketches, probes_of, size_partitions
from provtrail.llm.license_scan import TEMPLATES, scan_licenses
from provtrail.llm.line_dedup import dedup_lines, without_repeated_lines

#: Extra columns whose names clash with what operators make.
CLASH = ["h1", "size", "shard", "tree", "rep", "gone", "words", "score", "pattern", "bucket", "n", "block"]
SCHEMA = "doc_id long, text string, lang string, " + ", ".join(f"{c} string" for c in CLASH)
RNG = random.Random(5)
VOCAB = ["".join(RNG.choice("abcdefgh") for _ in range(RNG.randint(2, 7))) for _ in range(300)]


def prose(n, seed):
    rng = random.Random(seed)
    return " ".join(rng.choice(VOCAB) for _ in range(n))


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", *["x"] * len(CLASH)) for i, t in rows], SCHEMA)


LINE = "This line is surely longer than forty code points, isn't it?"
ODD = [
    (1, None), (2, ""), (3, " \n\t\n"), (None, "a row without an id " * 3), (None, LINE), (4, LINE), (5, "x\n" + LINE.upper() + " "), (6, LINE), (7, LINE + "\n" + LINE), (8, LINE),
    (9, prose(9000, 1)), (10, "é" * 50 + "́ ß İ ﬁ 漢字 \x00 \x1c <|endoftext|> it's"), (11, "one two"), (11, "one two"), (12, prose(100, 2)), (13, prose(100, 2)), (14, "12 34 !!"),
    (15, "Released under the MIT License. " + prose(10, 3)), (16, "the apache license and the mit license"),
]


@pytest.fixture(scope="module")
def odd(spark):
    return frame(spark, ODD)


@pytest.fixture(scope="module")
def none(spark):
    return frame(spark, [])


# --- line dedup ---------------------------------------------------------------------------


def lines_by_hand(rows, least=40, docs=5):
    lower = lambda s: "".join(c.lower() if "A" <= c <= "Z" else c for c in s)
    key = lambda line: lower(line.strip(" \t\n\x0b\x0c\r"))
    holders = defaultdict(set)
    for i, t in rows:
        if i is not None:
            for line in (t or "").split("\n"):
                holders[key(line)].add(i)
    out = Counter()
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if i is None or len(key(x)) < least or len(holders[key(x)]) < docs or max(holders[key(x)]) == i]
        out[i, len(lines), len(lines) - len(kept), "\n".join(kept)] += 1
    return out


@pytest.mark.parametrize("batches", [1, 3, 20])
def test_line_dedup(odd, batches):
    got = Counter((r.doc_id, r.n_lines, r.n_dropped, r.kept_text) for r in dedup_lines(odd, batches=batches, fanout=2).collect())
    assert got == lines_by_hand(ODD)
    assert sum(n * c for (_, _, n, _), c in got.items()) == 5  # one of 4, 5 and 6, both of 7


def test_line_dedup_leaves_nothing_behind(spark, odd):
    before = {t.name for t in spark.catalog.listTables()}
    assert dedup_lines(odd, batches=5, fanout=2).count() == len(ODD)
    assert {t.name for t in spark.catalog.listTables()} == before


def test_line_dedup_of_many_lines(spark):
    """Time grows with the lines and not with their square."""
    long = "\n".join(f"{LINE} number {k % 500}" for k in range(15_000))
    rows = [(i, long) for i in range(5)]
    got = {r.doc_id: r.n_dropped for r in dedup_lines(frame(spark, rows)).collect()}
    assert got == {0: 15_000, 1: 15_000, 2: 15_000, 3: 15_000, 4: 0}


def test_line_dedup_with_outlier_and_repeated_ids(spark):
    rows = [(i, f"{LINE} {i % 3}\nown line {i}") for i in range(40)] + [(10**15, LINE + " 1"), (-5, LINE + " 2"), (7, LINE + " 0\n" + LINE + " 2"), (7, LINE + " 0\n" + LINE + " 2")]
    got = Counter((r.doc_id, r.n_lines, r.n_dropped, r.kept_text) for r in dedup_lines(frame(spark, rows), batches=4).collect())
    assert got == lines_by_hand(rows)
    with pytest.raises(TypeError):
        dedup_lines(spark.createDataFrame([("a", "x")], "doc_id string, text string"))


def test_line_dedup_keeps_columns(odd, none):
    out = without_repeated_lines(odd)
    assert out.columns == odd.columns and out.count() == odd.count()
    assert Counter(r.text or "" for r in out.collect()) == Counter(k[3] for k, c in lines_by_hand(ODD).items() for _ in range(c))
    assert dedup_lines(none).isEmpty()


# --- decontamination ----------------------------------------------------------------------


def items_of(spark, rows):
    return spark.createDataFrame(rows, "item_id long, text string")


def test_decontamination(spark, odd, none):
    quote = prose(40, 7)
    cut = quote.split()
    docs = [(1, prose(3000, 8) + " " + quote.upper() + ", " + prose(3000, 9)), (2, prose(50, 10)), (3, " ".join(cut[:37])), (4, " ".join(cut[:20])), (5, None), (6, "short item"), (7, "a short item here"), (None, quote)]
    items = [(1, quote), (2, "short item"), (3, None), (4, ""), (None, quote), (5, quote), (5, quote)]
    got = {(r.doc_id, r.item_id): (r.n_item, r.n_shared) for r in contained_items(frame(spark, docs), items_of(spark, items)).collect()}
    assert got == {(1, 1): (36, 36), (1, 5): (36, 36), (3, 1): (36, 33), (3, 5): (36, 33), (6, 2): (1, 1)}
    assert contained_items(none, items_of(spark, items)).isEmpty() and contained_items(odd, items_of(spark, [])).isEmpty()


def test_size_partitions(spark):
    """Each partition has bounds of its own, searches less than one bound for all, and nothing is lost."""
    items = [(k, prose(m, 100 + k)) for k, m in enumerate([5, 6, 9, 12, 20, 30, 50, 70, 100, 300])]
    rng = random.Random(4)
    docs = []
    for d in range(120):
        words = prose(rng.choice([8, 40, 200, 900]), 1000 + d).split()
        item = rng.choice(items)[1].split()
        part = item[: max(1, round(len(item) * rng.choice([0.5, 0.8, 0.85, 1.0])))]
        at = rng.randrange(len(words))
        docs.append((d, " ".join(words[:at] + part + words[at:])))
    shingles = lambda t: near_dup.shingle_set(t)
    want = {}
    for d, t in docs:
        for k, x in items:
            both = len(shingles(t) & shingles(x))
            if both >= 0.8 * len(shingles(x)) - 1e-9:
                want[d, k] = both
    got = {(r.doc_id, r.item_id): r.n_shared for r in contained_items(frame(spark, docs), items_of(spark, items)).collect()}
    assert want and got == want
    rows = items_of(spark, items).select("item_id", alnum_words(F.col("text")).alias("words"), F.col("item_id").alias("item_row"))
    parts = size_partitions(item_sketches(rows, 5, 0.8))
    assert [p for p, *_ in parts] == sorted({int(math.log2(len(shingles(x)))) for _, x in items})
    assert all(need == min(math.ceil(0.8 * len(shingles(x)) - 1e-9) for _, x in items if int(math.log2(len(shingles(x)))) == p) for p, need, *_ in parts)
    words = frame(spark, docs).select("doc_id", alnum_words(F.col("text")).alias("words"))
    own = probes_of(words, parts, 5).count()
    top = max(t for *_, t in parts)
    assert own < probes_of(words, [(p, 1, k, top) for p, _, k, _ in parts], 5).count()


def test_short_items_in_long_documents(spark):
    docs = [(1, prose(30, 1) + " Four wordz of, item! " + prose(30, 2)), (2, "wordz item"), (3, "an item of wordz"), (4, "xx four wordz of item"), (5, None)]
    items = [(1, "four wordz of item"), (2, "of item"), (3, "wordz item"), (4, "")]
    got = {(r.doc_id, r.item_id): (r.n_item, r.n_shared, r.containment) for r in contained_items(frame(spark, docs), items_of(spark, items), short_inside=True).collect()}
    assert got == dict.fromkeys([(1, 1), (1, 2), (2, 3), (4, 1), (4, 2)], (1, 1, 1.0))


# --- licenses -----------------------------------------------------------------------------


def test_licenses(odd, none):
    got = {r.doc_id: r for r in scan_licenses(odd).collect()}
    assert (got[15].n_base, got[15].first_word, got[15].base_labels, got[15].labels, got[15].score) == (1, 3, "mit", "mit", 1.0)
    assert (got[16].n_base, got[16].first_word, got[16].last_word, got[16].labels) == (2, 1, 5, "apache,mit")
    assert (got[1].n_words, got[1].n_base, got[1].first_word, got[1].labels, got[1].score) == (0, 0, None, "", 0.0)
    assert scan_licenses(odd).count() == len(ODD) and scan_licenses(none).isEmpty()


def test_license_threshold(spark):
    rows = [(1, "all rights reserved"), (2, "rights reserved"), (3, "x\nreserved, ALL the rights\ny"), (4, "Licensed under the CC BY NC 4"), (5, "general public licence")]
    got = {r.doc_id: (r.labels, round(r.score, 3)) for r in scan_licenses(frame(spark, rows)).collect()}
    assert got == {1: ("reserved", 1.0), 2: ("", 0.0), 3: ("reserved", 1.0), 4: ("cc-by-nc", 0.857), 5: ("", 0.0)}


LONG = [(label, text) for label, text in TEMPLATES if len(text.split()) > 10]


@pytest.mark.parametrize("mark", ["", "# ", "dnl "])
def test_wrapped_notices(spark, mark):
    rows, want = [], {}
    for label, text in LONG:
        for width in (30, 45, 70):
            wrapped = "\n".join(mark + line for line in textwrap.wrap(text, width))
            rows.append((len(rows), f"{prose(40, 7)}\n{wrapped}\n{prose(40, 8)}"))
            want[rows[-1][0]] = label
    got = {r.doc_id: r.labels for r in scan_licenses(frame(spark, rows)).collect()}
    assert got == want


def test_scattered_words_are_no_window(spark):
    rows = [(1, "all\n" + prose(9, 1) + "\nrights\n" + prose(9, 2) + "\nreserved"), (2, "all\nrights\nreserved")]
    got = {r.doc_id: (r.labels, r.score) for r in scan_licenses(frame(spark, rows)).collect()}
    assert got == {1: ("", 0.0), 2: ("reserved", 1.0)}


def test_licenses_of_one_form(spark):
    rows = [
        (1, "Licensed under CC BY-NC 4.0."), (2, "Licensed under CC BY-SA 4.0."), (3, "Licensed under CC BY 4.0"), (4, "Released under the Apache License"),
        (5, "released under the terms of the BSD license"), (6, "Released under\nthe MIT\nLicense"), (7, "This work is licensed under the Foo Bar Public License, version 3"), (8, "Licensed under CC\nBY-NC 4.0"),
        (9, "This Source Code Form is subject to the terms of the Foo Public License"),
    ]
    got = {r.doc_id: r.labels for r in scan_licenses(frame(spark, rows)).collect()}
    assert got == {1: "cc-by-nc", 2: "cc-by-sa", 3: "", 4: "apache", 5: "", 6: "mit", 7: "", 8: "cc-by-nc", 9: ""}


# --- sharding -----------------------------------------------------------------------------


@pytest.mark.parametrize("law", ["bytes", "rows"])
def test_sharding(spark, odd, none, law):
    rows = [(i, prose(RNG.randint(1, 80), i) if i % 3 else "the same text in a third of all rows") for i in range(3000)] + ODD
    got = sharding.assign_shards(frame(spark, rows), 7, law, ranges=3).collect()
    assert len(got) == len(rows)
    by = defaultdict(list)
    for r in got:
        by[r.shard].append(r)
        raw = (r.text or "").encode()
        assert (r.size, r.text_crc32, r.law, r.grown_shard) == (len(raw) + 1, zlib.crc32(raw), law, None)
    weights = [sum(r.size if law == "bytes" else 1 for r in v) for v in by.values()]
    assert len(by) == 7 and all(sorted(r.slot for r in v) == list(range(len(v))) for v in by.values())
    assert max(weights) - min(weights) <= (1 if law == "rows" else max(r.size for r in got))
    assert sharding.assign_shards(none, 4).isEmpty()


REPEATED = {
    "six of one row": [(1, "same text")] * 6 + [(i, f"t{i}") for i in range(2, 12)],
    "equal texts without id": [(None, "x" * 18)] * 40,
    "no ids": [(None, f"text {i % 7}") for i in range(101)],
    "all one row": [(5, "again")] * 97,
    "nulls and a giant": [(None, None)] * 50 + [(1, "y" * 5000)] + [(2, "")] * 49,
    "a third of all": [(9, "hot")] * 100 + [(i, prose(3, i)) for i in range(200)],
}


@pytest.mark.parametrize("case", REPEATED)
@pytest.mark.parametrize("law", ["bytes", "rows"])
def test_laws_hold_with_repeats(spark, case, law):
    rows, shards = REPEATED[case], 4
    got = sharding.assign_shards(frame(spark, rows), shards, law, tolerance=0.0, ranges=2).collect()
    assert Counter((r.doc_id, r.text) for r in got) == Counter(rows)
    for s in range(shards):
        assert sorted(r.slot for r in got if r.shard == s) == list(range(sum(r.shard == s for r in got)))
    weights = [sum(r.size if law == "bytes" else 1 for r in got if r.shard == s) for s in range(shards)]
    assert max(weights) - min(weights) <= (1 if law == "rows" else 2 * max(r.size for r in got))
    equal = defaultdict(list)
    for r in sorted(got, key=lambda r: (r.shard, r.slot)):
        equal[r.text or ""].append((r.shard, r.slot))
    order = [p for p in sorted((r.shard, r.slot) for r in got)]
    for places in equal.values():  # equal texts lie side by side
        at = [order.index(p) for p in places]
        assert at == list(range(at[0], at[0] + len(at)))


def test_sharding_without_text(spark, odd):
    slim = sharding.assign_shards(odd, 5, with_text=False)
    key = lambda r: (r.doc_id is not None, r.doc_id or 0, r.text_crc32, r.shard, r.slot)
    same = sharding.assign_shards(odd, 5).drop("text")
    assert slim.columns == same.columns and sorted(map(key, slim.collect())) == sorted(map(key, same.collect()))


def test_few_rows_many_shards(spark):
    got = sharding.assign_shards(frame(spark, [(1, "a"), (1, "a"), (2, None)]), 16).collect()
    assert sorted((r.shard, r.slot) for r in got)[0][1] == 0 and len(got) == 3


# --- tokens -------------------------------------------------------------------------------

ALPHABET = "abcdefgh ABC\n\t\r\x0b\x1c\x00\x85\xa0 éÉßİΣςﬁ漢\U0001f600́'sStT.,!?<|>0123٣²½"


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(queries.vocabulary_path())


@given(st.lists(st.text(ALPHABET, max_size=60), max_size=12))
@settings(max_examples=150, deadline=None)
def test_pair_index_equals_library(library, texts):
    enc = bpe.encoder(queries.vocabulary_path())
    for text, ids in zip(texts, enc.encode(texts), strict=True):
        want = library.encode(text, add_special_tokens=False).ids
        assert ids.tolist() == want and enc.decode(ids) == library.decode(want, skip_special_tokens=False)


def test_round_trip(odd, none, library):
    got = Counter((r.doc_id, tuple(r.ids), r.decoded) for r in bpe.round_trip(odd, queries.vocabulary_path()).collect())
    want = Counter()
    for i, t in ODD:
        ids = library.encode(t or "", add_special_tokens=False).ids
        want[i, tuple(ids), library.decode(ids, skip_special_tokens=False)] += 1
    assert got == want and bpe.round_trip(none, queries.vocabulary_path()).isEmpty()
    encoded = bpe.encode(odd, queries.vocabulary_path())
    assert {(r.doc_id, r.decoded) for r in bpe.decode(encoded, queries.vocabulary_path()).collect()} == {(i, d) for i, _, d in want}


def test_equal_symbols_merge_from_the_left(library):
    enc = bpe.encoder(queries.vocabulary_path())
    for word in ("a" * 17, "ha" * 9, "ooooo", "!!!!!!!"):
        assert enc.encode([word])[0].tolist() == library.encode(word, add_special_tokens=False).ids


def test_pair_index_takes_little_memory():
    """Of many new words: places of 32 bits, and ids without an object for each."""
    rng = random.Random(5)
    words = {"".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=8)) for _ in range(60_000)}
    enc = bpe.encoder(queries.vocabulary_path())
    tracemalloc.start()
    try:
        found = enc.learn(words)
        kept, most = tracemalloc.get_traced_memory()
    finally:
        tracemalloc.stop()
    assert set(found) == words and most < 90 * 8 * len(words) and kept < 130 * len(words)


def test_token_files(odd, none, library, spark):
    files = token_files.write_files(odd, queries.vocabulary_path())
    got = token_files.digest_files(files).collect()
    rows = sorted(ODD, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or ""))
    start, want = 0, []
    for i, t in rows:
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        want.append((i, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    key = lambda r: r[1]
    assert sorted(map(tuple, got), key=key) == want
    some = token_files.read_files(files, {9, 11}).collect()
    assert sorted(r.doc_id for r in some) == [9, 11, 11] and all(r.ids[-1] == 1 for r in some)
    assert token_files.digest_files(token_files.write_files(none, queries.vocabulary_path())).isEmpty()


def test_files_end_and_rows_without_id_are_split(spark, library):
    rows = [(None, prose(4, i % 30)) for i in range(300)] + [(i // 2, prose(3, i)) for i in range(100)]
    spark.conf.set("spark.sql.adaptive.enabled", "false")  # it would join these small partitions
    try:
        files = token_files.write_files(frame(spark, rows), queries.vocabulary_path(), file_docs=40, file_ids=300)
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    parts = Counter(r.part for r in files.collect())
    assert len(parts) > 1 and max(parts.values()) > 1 and all(r.n_docs <= 40 for r in files.collect())
    start, want = 0, []
    for i, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1])):
        n = len(library.encode(t, add_special_tokens=False).ids) + 1
        want.append((i, start, n))
        start += n
    got = [(r.doc_id, r.start, r.n_tokens) for r in token_files.digest_files(files).collect()]
    assert sorted(got, key=lambda r: r[1]) == want


def test_reader_takes_only_the_frames_it_needs():
    out = io.BytesIO()
    writer = token_files.Writer(out, frame_bytes=40)
    docs = {i: np.arange(i, i + 7, dtype="<u4") for i in range(20)}
    for i, ids in docs.items():
        writer.add(i, ids.tobytes())
    writer.close()
    reader = token_files.Reader(io.BytesIO(out.getvalue()))
    read = []
    frame_of = reader.frame
    reader.frame = lambda k: read.append(k) or frame_of(k)
    assert [(i, x.tolist()) for i, x in reader.documents({3})] == [(3, docs[3].tolist())] and len(read) == 1 < len(reader.stored)
    damaged = bytearray(out.getvalue())
    damaged[12] ^= 255
    with pytest.raises(Exception):  # noqa: B017
        token_files.Reader(io.BytesIO(bytes(damaged))).frame(0)
    with pytest.raises(ValueError):
        token_files.Reader(io.BytesIO(b"x" * 100))


# --- near duplicates ----------------------------------------------------------------------


def components_by_hand(rows, threshold):
    sets = {i: near_dup.shingle_set(t) for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= round(100 * threshold, 6) * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}


def near_copies(n, words, edits, seed, start):
    rng = random.Random(seed)
    base = prose(words, seed).split()
    rows = [(start, " ".join(base))]
    for k in range(1, n):
        copy = list(base)
        for _ in range(rng.randint(0, edits)):
            copy[rng.randrange(words)] = rng.choice(VOCAB)
        rows.append((start + k, " ".join(copy)))
    return rows


@pytest.mark.parametrize("threshold", [0.85, 0.8])
def test_near_duplicates(spark, threshold):
    rows = near_copies(120, 150, 3, 1, 0) + near_copies(20, 60, 1, 2, 500) + [(i, prose(80, i)) for i in range(1000, 1060)]
    rows += [(2000, None), (2001, ""), (2002, "a b"), (2003, "A  b"), (2004, "a b c")]
    got = near_dup.near_duplicates(frame(spark, rows), threshold).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == components_by_hand(rows, threshold)
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)


def test_near_duplicates_of_odd_rows(odd, none):
    got = near_dup.near_duplicates(odd).collect()
    assert len(got) == len(ODD) and all(r.kept and r.component_id is None for r in got if r.doc_id is None)
    by = {r.doc_id: r.component_id for r in got}
    assert by[13] == 12 and by[1] == 1 and by[11] == 11 and by[6] == 4
    assert near_dup.near_duplicates(none).isEmpty()


def test_hot_region_is_dealt_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(near_dup, "REGION_ROWS", 16)
    monkeypatch.setattr(near_dup, "BROADCAST_IDS", 0)
    rows = near_copies(150, 120, 4, 3, 0)
    got = near_dup.near_duplicates(frame(spark, rows)).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == components_by_hand(rows, 0.85)


def test_hot_regions_are_cut_deeper(spark):
    rows = [(t, t, r, bytes([0, 0, 0, t]) * 4 + bytes([0, 0, 0, r % k] * 2) + bytes([0, 0, 0, r]) * 2) for t, k in ((0, 1), (1, 4)) for r in range(40)]
    rows += [(2, 9, r, bytes(32)) for r in range(5)]
    members = spark.createDataFrame(rows, "tree int, region long, rep long, label binary")
    got = defaultdict(list)
    for r in near_dup.deeper(members, 4, 12).collect():
        got[r.tree, r.region].append(r.rep)
    # tree 0 is alike up to the sixth value, where the last two differ; tree 1 falls into four at the fifth
    assert sorted(map(len, got.values())) == [1] * 40 + [10] * 4
    assert near_dup.deeper(members.where("tree = 2"), 4, 12) is None
    assert sum(map(len, near_dup.deeper(members.select("tree", "region", "rep", F.lit(bytes(32)).alias("label")), 4, 12).groupBy("region").agg(F.collect_list("rep")).toPandas()["collect_list(rep)"])) == 80


def test_many_components_in_one_region(spark, monkeypatch):
    """One long common part, many families of near copies: a hot region that falls into many components."""
    monkeypatch.setattr(near_dup, "REGION_ROWS", 8)
    common = prose(90, 5)
    rows = [(100 * f + k, f"{common} {prose(14, 50 + f)} {' '.join(VOCAB[k : k + 2])}") for f in range(12) for k in range(6)]
    got = near_dup.near_duplicates(frame(spark, rows), 0.9).collect()
    want = components_by_hand(rows, 0.9)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want and len({c for _, c in want.values()}) > 5


def test_refused_pairs_give_way_to_others():
    import pyarrow as pa

    def batch(reps):
        n = len(reps)
        raw = np.zeros(near_dup.TREES * near_dup.DEPTH, ">u4").tobytes()
        return pa.RecordBatch.from_pydict({"rep": reps, "root": reps, "n": [3] * n, "signature": pa.array([raw] * n), "shingles": pa.array([np.arange(3, dtype="<u8").tobytes()] * n), "tree": [0] * n})

    for refused, want in ((frozenset(), [(1, 5)]), (frozenset({(1, 5)}), [(2, 5)])):
        block = near_dup._Block(0.85, 4, refused)
        block.hold(batch([1, 2]))
        assert block.links(batch([5]))[:1] == want


def test_depth_follows_the_threshold():
    for t in (0.95, 0.85, 0.8, 0.5):
        d = near_dup.least_depth(t)
        assert (1 - t**d) ** near_dup.TREES <= near_dup.MISS or d == 1


# --- language model -----------------------------------------------------------------------


def test_lm_counts(spark, none):
    rows = [(i, prose(30 + i % 7, i // 2)) for i in range(80)] + [(500, None), (501, ""), (None, "no id"), (502, "brandnew words only")]
    docs = frame(spark, rows)
    got = {r.doc_id: r for r in lm.score_texts(docs, lm.in_training(F.col("doc_id"))).collect()}
    train = [(i, t) for i, t in rows if i is not None and zlib.crc32(str(i).encode()) % 10]
    counts = Counter(w for _, t in train for w in [*(t or "").encode().lower().split(), "<end>"])
    n, v = sum(counts.values()), len(counts)
    for i, t in rows:
        tokens = [*(t or "").encode().lower().split(), "<end>"]
        base = sum(math.log10((counts[w] + 0.1) / (n + 0.1 * (v + 1))) for w in tokens)
        assert (got[i].n_tokens, got[i].n_known, got[i].train_tokens) == (len(tokens), sum(counts[w] > 0 for w in tokens), n)
        assert got[i].base_score == pytest.approx(base) and got[i].score < 0
    assert lm.score_texts(none, lm.in_training(F.col("doc_id"))).isEmpty()
    untrained = lm.score_texts(docs, F.lit(False)).collect()
    assert all(r.base_score == 0 and r.score == 0 for r in untrained)
    repeated = lm.score_texts(frame(spark, [(1, "x y z"), (1, "x y z"), (2, "long " * 30_000)]), F.lit(True)).collect()
    assert Counter((r.doc_id, r.n_tokens, r.train_tokens) for r in repeated) == {(1, 4, 30_009): 2, (2, 30_001, 30_009): 1}


def lm_by_hand(rows, aside, order):
    """Scores of rows (id, text, train) by dictionaries and loops over tokens."""

    def grams(text):
        words, out = [*(text or "").encode().lower().split(), "<end>"], []
        for i, w in enumerate(words):
            own = [(w,)]
            for k in range(2, order + 1):
                own.append(("<start>", k, w) if i == 0 else (*out[i - 1][k - 2], w))
            out.append(own)
        return out

    def learned(part):
        counts = [Counter(g[k] for _, t in part for g in grams(t)) for k in range(order)]
        return counts, sum(counts[0].values()), len(part), len(counts[0])

    def steps(text, model):
        counts, n, docs, _ = model
        out = grams(text)
        for i, own in enumerate(out):
            row = [(n > 0, 0, counts[0][own[0]] / max(n, 1))]
            for k in range(1, order):
                context = docs if i == 0 else counts[k - 1][out[i - 1][k - 1]]
                row.append((context > 0, int(math.log2(context + 1)), counts[k][own[k]] / max(context, 1)))
            yield row

    def mixed(row, weights, model):
        p = 1 / (model[3] + 1)
        for a, (known, bucket, own) in zip(weights, row):
            if known:
                p = a.get(bucket, 0.5) * own + (1 - a.get(bucket, 0.5)) * p
        return p

    kept = learned([(i, t) for i, t, train in rows if train and i not in aside])
    weights = []
    for k in range(order):
        seen = defaultdict(Counter)
        for i, t, train in rows:
            if train and i in aside:
                for row in steps(t, kept):
                    known, bucket, own = row[k]
                    ratio = own / mixed(row, weights, kept)
                    if known:
                        seen[bucket][2.0 ** ((math.floor(math.log2(ratio) * 8) + 0.5) / 8) if ratio else 0.0] += 1
        a = dict.fromkeys(seen, 0.5)
        for _ in range(200):
            new = {b: (sum(n * a[b] * r / (a[b] * r + 1 - a[b]) for r, n in cells.items()) + 0.5) / (sum(cells.values()) + 1) for b, cells in seen.items()}
            a = {b: min(max(x, 1e-6), 1 - 1e-6) for b, x in new.items()}
        weights.append(a)
    model = learned([(i, t) for i, t, train in rows if train])
    return {i: sum(math.log10(mixed(row, weights, model)) for row in steps(t, model)) for i, t, _ in rows}


@pytest.mark.parametrize("order", [1, 2, 3])
def test_lm_equals_brute_force(spark, order):
    rng = random.Random(order)
    rows = [(i, " ".join(rng.choices(VOCAB[:40], range(40, 0, -1), k=rng.randint(0, 60))) if i % 9 else prose(25, i % 4), i % 5 != 0) for i in range(150)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, learn boolean")
    aside = {r.doc_id for r in docs.where(lm.put_aside(F.col("doc_id"))).collect()}
    assert 5 < len(aside) < 40
    got = {r.doc_id: r.score for r in lm.score_texts(docs.repartition(3), F.col("learn"), order=order).collect()}
    assert got == pytest.approx(lm_by_hand(rows, aside, order), rel=1e-5)


def test_lm_learns_word_order(spark):
    rows = [(i, " ".join(["alpha beta gamma delta"] * 5)) for i in range(60)] + [(60 + i, " ".join(RNG.sample(["alpha", "beta", "gamma", "delta"] * 5, 20))) for i in range(20)]
    got = {r.doc_id: r.score for r in lm.score_texts(frame(spark, rows), F.col("doc_id") < 60).collect()}
    assert min(got[i] for i in range(60)) > max(got[i] for i in range(60, 80))


def test_lm_weights_follow_the_context():
    sure, idle = (int(lm.cell_of(np.array([x]))[0]) for x in (50.0, 0.02))
    w = lm.learn_weights([(6 * lm.CELLS + sure, 50), (2 * lm.CELLS + idle, 50)])
    assert w[6] > 0.9 and w[2] < 0.1 and w[9] == 0.5


# --- language -----------------------------------------------------------------------------


def language_by_hand(rows, texts, max_words):
    """(language, posterior) of texts by plain dictionaries; rows: (text, lang)."""
    counts = {"word": defaultdict(Counter), "gram": defaultdict(Counter)}
    for text, lang in rows:
        for w in language.words_of(text):
            counts["word"][lang][w] += 1
            for n in range(1, 5):
                counts["gram"][lang].update(f" {w} "[i : i + n] for i in range(len(w) + 3 - n))
    langs = sorted(counts["word"])
    for kind, by in counts.items():
        for lang in langs:
            best = sorted(((-n, k) for k, n in by[lang].items() if n > 1 or kind == "gram"))[:max_words]
            by[lang] = Counter({k: -n for n, k in best})
    known = {kind: set().union(*by.values()) for kind, by in counts.items()}

    def log(kind, key, lang):
        own = counts[kind][lang]
        return math.log((own[key] + 0.5) / (sum(own.values()) + 0.5 * (len(known[kind]) + 1)))

    out = []
    for text in texts:
        total = dict.fromkeys(langs, 0.0)
        for w in language.words_of(text):
            parts, padded, i = [("word", w)] if w in known["word"] else [], f" {w} ", 0
            while not parts and i < len(padded) or parts and parts[0][0] == "gram" and i < len(padded):
                n = next((n for n in (4, 3, 2, 1) if i + n <= len(padded) and padded[i : i + n] in known["gram"]), 0)
                if n:
                    parts.append(("gram", padded[i : i + n]))
                i += max(n, 1)
            for lang in langs:
                total[lang] += sum(log(kind, key, lang) for kind, key in parts)
        top = max(total.values())
        best = max(langs, key=lambda x: (total[x], x))
        out.append((best, 1 / sum(math.exp(v - top) for v in total.values())))
    return out


def test_language_equals_brute_force(spark):
    rng = random.Random(3)
    words = {x: ["".join(rng.choices(a, k=rng.randint(2, 6))) for _ in range(40)] for x, a in (("aa", "abcdé"), ("bb", "bcdef"), ("cc", "defgh"))}
    rows = [(i, " ".join(rng.choices(words[x], k=8)), x) for i in range(60) for x in words] + [(900, None, "aa"), (901, "text", None), (7, "repeat repeat", "bb"), (7, "repeat repeat", "bb")]
    texts = [" ".join(rng.choices(words["aa"] + words["bb"] + ["ghhg", "xyz", "repeat"], k=rng.randint(1, 12))) for _ in range(80)]
    model = language.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"), max_words=50)
    want = language_by_hand([(t, x) for _, t, x in rows if t and x], texts, 50)
    got = list(zip(*model.predict(texts), strict=True))
    assert [g for g, _ in got] == [w for w, _ in want] and [s for _, s in got] == pytest.approx([s for _, s in want], rel=1e-9)


def test_table_and_entries_agree(monkeypatch):
    rng = random.Random(1)
    rows = [(x, kind, key, rng.randint(1, 9)) for x in "abc" for kind in ("word", "gram") for key in rng.sample(["ab", "cd", "e", "fg", "a", "b"], 4)]
    texts = ["ab cd xx", "e abfg cd", "gg", "1 2"]
    table = language.LanguageModel.from_counts(rows)
    monkeypatch.setattr(language, "CACHE_CELLS", 10)
    entries = language.LanguageModel.from_counts(rows)
    assert table.dense is not None and entries.dense is None
    assert table.predict(texts)[0] == entries.predict(texts)[0] and table.predict(texts)[1] == pytest.approx(entries.predict(texts)[1])


def test_many_languages_stay_sparse():
    spelt = lambda k, i: "".join(chr(97 + int(c)) for c in f"{k:03}{i:02}")
    rows = [(f"l{k:03}", kind, spelt(k, i), 5) for k in range(200) for i in range(20) for kind in ("word", "gram")]
    model = language.LanguageModel.from_counts(rows)
    assert len(model.log) == len(rows) and model.dense is not None and model.predict([f"{spelt(150, 3)} {spelt(150, 4)}"])[0] == ["l150"]


def test_language(spark, odd, none):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = queries.op7_language(spark, "/root/testdata/sf0.01").join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    n, right = out.count(), out.where("lang = lang_pred").count()
    assert n > 150 and right / n > 0.98
    model = language.fit(docs, max_docs=200)
    got = {r.doc_id: r for r in language.identify(odd, model).collect()}
    assert [got[i].lang_pred for i in (1, 2, 3, 14)] == ["und"] * 4 and got[9].lang_pred != "und"
    assert all(0 <= r.score <= 1 for r in got.values()) and language.identify(none, model).isEmpty()
    empty = language.fit(none)
    assert {r.lang_pred for r in language.identify(odd, empty).collect()} == {"und"}
    as_column = odd.select("doc_id", language.language_of(odd, model).alias("x")).collect()
    assert Counter((r.doc_id, r.x) for r in as_column) == Counter((r.doc_id, r.lang_pred) for r in language.identify(odd, model).collect())


def test_unseen_words_back_off():
    model = language.LanguageModel.from_counts([("a", "word", "the", 9), ("b", "word", "der", 9), ("a", "gram", "th", 5), ("b", "gram", "ch", 5), ("a", "gram", "x", 1)])
    assert model.predict(["the"])[0] == ["a"] and model.predict(["der"])[0] == ["b"]
    assert model.predict(["thorn"])[0] == ["a"] and model.predict(["ch"])[0] == ["b"]
    assert model.predict([None, "", "12 _"]) == (["und"] * 3, [0.0] * 3)


# --- quality ------------------------------------------------------------------------------


def quality_by_hand(texts, rounds=200):
    """(pattern, posterior) of each text, with loops over documents."""
    import re

    def votes(text):
        words = re.findall(r"[^ \t\n\x0b\x0c\r]+", text or "")
        windows = Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
        inside = {i + k for i in range(len(words) - 7) if windows[tuple(words[i : i + 8])] > 1 for k in range(8)}
        lines = [x for x in (text or "").split("\n") if x.strip(" \t\n\x0b\x0c\r")]
        letters = [c for c in text or "" if c.isascii() and c.isalpha()]
        n = len(words)
        found = {
            "n_words": n, "word_chars": sum(map(len, words)), "n_symbols": sum(c in "#*$%&|<>" for c in text or ""), "n_dup_lines": len(lines) - len(set(lines)),
            "n_repeat_words": len(inside), "upper": sum(c.isupper() for c in letters) / max(len(letters), 1), "echo": sum(a == b for a, b in zip(words, words[1:])) / max(n, 1),
            "punct": sum(w[-1] in ".,;:?!" for w in words) / max(n, 1), "shout": (text or "").count("!!") / max(n, 1),
            "stop": sum(w.lower().rstrip(".,;:?!").encode() in quality.STOP for w in words) / max(n, 1), "lines": len(lines),
        }
        return found, [rule(found) for _, rule in quality.RULES]

    cast = [votes(t)[1] for t in texts]
    p, share = [[quality.START[c].tolist() for c in (0, 1)] for _ in quality.RULES], 0.85

    def good(v):
        log = math.log(share / (1 - share)) + sum(math.log(p[r][1][x + 1] / p[r][0][x + 1]) for r, x in enumerate(v))
        return 1 / (1 + math.exp(-max(min(log, 50), -50)))

    for _ in range(rounds):
        post = [good(v) for v in cast]
        was, share = share, min(max((sum(post) + 20 * share) / (len(texts) + 20), 0.01), 0.99)
        for r in range(len(quality.RULES)):
            for c in (0, 1):
                seen = [20 * quality.START[c][x + 1] + sum((g if c else 1 - g) for g, v in zip(post, cast) if v[r] == x) for x in (-1, 0, 1)]
                p[r][c] = [x / sum(seen) for x in seen]
        if abs(was - share) < 1e-9:
            break
    return [(votes(t)[0], good(v)) for t, v in zip(texts, cast)]


def test_quality_equals_brute_force(spark):
    rng = random.Random(8)
    texts = [prose(rng.randint(0, 60), i) for i in range(30)] + [" ".join(["spam now!!"] * 20)] * 6 + ["## $$ %% && || <<>> " * 9] * 5
    texts += ["The cat is on the mat, and it sat in the sun. " * k for k in (1, 2, 3)] + ["A line here.\nA line here.\n\n  \nA line here."] * 3 + ["SHOUT LOUD AGAIN " * 8, None, "", "é ü. x"]
    want = quality_by_hand(texts)
    got = {r.doc_id: r for r in quality.judge_quality(frame(spark, list(enumerate(texts)))).collect()}
    for i, (found, q) in enumerate(want):
        r = got[i]
        assert {c: r[c] for c in quality.COUNTS} == {c: found[c] for c in quality.COUNTS}
        assert r.quality == pytest.approx(q, rel=1e-6) and r.kept == (not r.base_failed and q >= 0.5)
        assert r.base_failed == (r.n_words < 20 or 100 * r.n_repeat_words > 30 * r.n_words)



def repeat_by_hand(words, width=8):
    seen = defaultdict(list)
    for k in range(len(words) - width + 1):
        seen[tuple(words[k : k + width])].append(k)
    return len({k + d for at in seen.values() if len(at) > 1 for k in at for d in range(width)})


@given(st.lists(st.sampled_from("ab"), max_size=60))
@settings(max_examples=100, deadline=None)
def test_repeated_windows(words):
    ids = np.array([ord(w) for w in words], np.int64)
    assert quality.repeated(ids) == repeat_by_hand(words)


def test_quality_counts(odd, none):
    got = {r.doc_id: r for r in quality.judge_quality(odd).collect()}
    for i, t in ODD:
        if i is None:
            continue
        words = (t or "").encode().split()
        chars = sum(c not in " \t\n\x0b\x0c\r" for c in t or "")
        assert (got[i].n_words, got[i].word_chars, got[i].n_symbols) == (len(words), chars, sum(c in "#*$%&|<>" for c in t or ""))
        assert got[i].n_repeat_words == repeat_by_hand(words)
        assert got[i].base_failed == (len(words) < 20 or 100 * got[i].n_repeat_words > 30 * len(words))
    assert got[7].n_dup_lines == 1 and quality.judge_quality(none).isEmpty()


def test_quality_agrees_with_labels(spark):
    sf = "/root/testdata/sf0.1"
    out = queries.op8_quality(spark, sf).drop("quality").join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("NOT base_failed")
    right = out.where((F.col("quality") == 1) == F.col("kept")).count()
    assert right / out.count() > 0.98


def test_accuracies_without_documents():
    share, p = quality.fit_accuracies({})
    assert 0 < share < 1 and np.allclose(p.sum(2), 1) and quality.posterior([], share, p) == []
