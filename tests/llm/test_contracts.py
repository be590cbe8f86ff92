"""The queries' rows against plain Python versions, on a small table and on awkward rows."""

import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from bitextforge.llm import decontamination, fingerprints, near_dedup, packing, substring_dedup

from . import brute

LONG = " ".join(f"w{i % 701}" for i in range(9000))
PASSAGE = " ".join(f"p{i}" for i in range(60))
AWKWARD = [
    (1, None),
    (2, ""),
    (3, " \t\n "),
    (4, "one"),
    (5, "one"),
    (6, f"start here {PASSAGE} and an end"),
    (7, f"other {PASSAGE} joined {PASSAGE} tail"),
    (8, LONG),
    (9, LONG + " more"),
    (10, "Straße Über ÀÉ l'été 5 12,5 中文 é \x1c odd ÷ ª"),
    (11, "straße ÜBER"),
    (12, "a b " * 40),
    (13, "A B " * 41),
]


@pytest.fixture(scope="module")
def awkward(spark):
    # clashing and extra columns must do no harm
    return spark.createDataFrame(AWKWARD, "doc_id long, text string").withColumn("band", F.lit("x")).withColumn("rep", F.lit(None).cast("string")).repartition(3)


@pytest.fixture(scope="module")
def given(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return df, [(r.doc_id, r.text) for r in df.collect()]


def both(awkward, given):
    return (awkward, AWKWARD), given


def test_substring(awkward, given):
    for df, rows in both(awkward, given):
        got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.remove_repeats(df).collect()}
        assert got == brute.substring(rows)


def test_near(awkward, given):
    for df, rows in both(awkward, given):
        for k in (2, 5):
            got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in near_dedup.classes(df, k=k).collect()}
            assert got == brute.near(rows, k)


def test_near_links_between_middle_members_of_large_bands(spark):
    # all share 200 words; six in the middle have few words of their own, so they are near only to one another
    common = " ".join(f"c{i}" for i in range(200))
    rows = [(d, f"{common} " + " ".join(f"u{d}x{i}" for i in range(24 if 70 <= d < 76 else 52))) for d in range(160)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    want = brute.near(rows, 1)
    assert sum(kept for _, _, kept in want.values()) == 155
    for more in ({}, {"block": 8}):
        assert {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in near_dedup.classes(df, k=1, **more).collect()} == want


def test_near_finds_every_link_among_pages_of_one_template(spark):
    # all pairs share the template (0.79 alike); thirty pairs share three words more and just pass 0.8
    rng = np.random.default_rng(4)
    own = {d: [f"u{d}x{i}" for i in range(27)] for d in range(400)}
    planted = rng.permutation(400)[:60].reshape(30, 2).tolist()
    for a, b in planted:
        own[b][:3] = own[a][:3]
    rows = [(d, " ".join([f"c{i}" for i in range(200)] + w)) for d, w in own.items()]
    want = {frozenset(p) for p in planted}
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    for block in (64, 1024):
        groups = defaultdict(set)
        for r in near_dedup.classes(df, k=1, block=block).collect():
            groups[r.component_id].add(r.doc_id)
        assert {frozenset(g) for g in groups.values() if len(g) > 1} == want


def test_near_moves_no_text_that_is_not_asked_for(spark):
    docs = spark.range(1000).select(F.col("id").alias("doc_id"), F.concat_ws(" ", F.lit("text of"), "id").alias("text"))
    got = near_dedup._texts(docs, docs.filter("doc_id < 10").select("doc_id"))
    assert 10 <= got.count() < 30 and got.filter("doc_id < 10").count() == 10
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()


def test_contamination(spark, awkward, given, sf_dir):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()] + [(900, None), (901, ""), (902, "One"), (903, PASSAGE)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    for df, rows in both(awkward, given):
        for limit in (1 << 22, 2000):
            got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, brute.sha(",".join(r["items"])), r.contaminated) for r in decontamination.scan(df, bench, limit=limit).collect()}
            assert got == brute.contamination(rows, items)


def test_contamination_of_rows_without_or_with_equal_ids(spark):
    rows = [(None, PASSAGE), (None, "clean words"), (3, PASSAGE), (3, "clean words"), (4, None), (5, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("_hits", F.lit(1))
    bench = spark.createDataFrame([(1, PASSAGE), (2, "other words " * 20), (None, "clean words")], "item_id long, text string")
    for limit in (1 << 22, 10):
        got = decontamination.scan(docs, bench, limit=limit).collect()
        assert sorted((r.doc_id or 0, r.n_words, r.n_hit, tuple(r["items"])) for r in got) == [(0, 2, 0, ()), (0, 60, 60, ("1",)), (3, 2, 0, ()), (3, 60, 60, ("1",)), (4, 0, 0, ()), (5, 0, 0, ())]
        kept = decontamination.keep_clean(docs, bench, limit=limit)
        assert kept.columns == docs.columns and kept.count() == 4


def test_contamination_spans(spark, awkward):
    bench = spark.createDataFrame([(1, PASSAGE)], "item_id long, text string")
    row = decontamination.scan(awkward, bench).filter("doc_id = 6").first()
    assert [AWKWARD[5][1][s["from"] : s["to"]] for s in row.spans] == [PASSAGE]


def test_packing_round_trip(spark, awkward, given):
    from bitextforge import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    added = [(1, "hello <|startoftext|> world"), (2, "a<|ENDOFTEXT|>b"), (3, "<|endoftext|>"), (4, "x < | > y")]
    special = spark.createDataFrame(added, "doc_id long, text string"), added
    for df, rows in (*both(awkward, given), special):
        pieces = packing.pack(df, with_ids=True).collect()
        docs, sequences = defaultdict(list), defaultdict(list)
        for p in pieces:
            docs[p.doc_id].append(p)
            sequences[p.sequence_id].append(p)
            assert zlib.crc32(np.array(p.ids, "<u4").tobytes()) == p.ids_crc32 and len(p.ids) == p.length > 0
        assert set(docs) == {d for d, _ in rows}
        for d, text in rows:
            want = [*t.encode(text or "", add_special_tokens=False).ids, 2]
            have = sorted(docs[d], key=lambda p: p.start)
            assert [x for p in have for x in p.ids] == want
            assert all(p.doc_tokens == len(want) for p in have)
            assert [p.start for p in have] == list(np.cumsum([0, *(p.length for p in have)])[:-1])
        padding = 0
        for ps in sequences.values():
            at = 0
            for p in sorted(ps, key=lambda p: p.offset):
                assert p.offset == at
                at += p.length
            assert at <= 4096
            padding += 0 if at & (at - 1) == 0 else 4096 - at
        assert padding == 0


def test_sum_of_squares_choice():
    out = []
    p = packing.SumOfSquares(10, out.append)
    for i, n in enumerate((6, 6, 4)):
        p.add((i, n), np.zeros(n, np.uint32))
    assert len(out) == 1 and [x[0][0] for x in out[0]] in ([0, 2], [1, 2])
    n = np.zeros(11, np.int64)
    n[[2, 3]] = 3, 1
    p = packing.SumOfSquares(10, out.append)
    p.count = n
    best = min([0, 2, 3], key=lambda h: sum(x * x for x in np.add(n, [(i == h + 4) - (h > 0 and i == h) for i in range(11)])[1:10]))
    assert p.level(4) == best


def test_packing_bounds_open_windows():
    out = []
    p = packing.SumOfSquares(100, out.append, max_open=8)
    for i in range(500):
        p.add((i, 60), np.full(60, i, np.uint32))
        assert p.open <= 9
    p.finish()
    assert sum(len(x[2]) for s in out for x in s) == 30000
    for i in range(500):
        assert sorted((s, len(x)) for q in out for d, s, x in q if d[0] == i)[0][0] == 0


def test_edits_and_fingerprints(awkward, given):
    for df, rows in both(awkward, given):
        for per_block in (4, 4000):
            got = fingerprints.with_edits(df, per_block=per_block).collect()
            assert {r.doc_id: (r.n_chars, r.edited_sha256) for r in got} == brute.edited(rows)
            text = dict(rows)
            by_text = {}
            for r in got:
                assert by_text.setdefault(text[r.doc_id] or "", r.fingerprint) == r.fingerprint
                assert 0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1


def test_fingerprint_estimates():
    rng = np.random.default_rng(5)
    from bitextforge.llm import kernel as K

    err = []
    for share in (0.0, 0.3, 0.6, 0.9):
        for size in (40, 2000):
            for _ in range(20):
                x = rng.integers(0, 2**63, 2 * size, dtype=np.int64).astype(np.uint64)
                n = int(size * share)
                a, b = x[:size], np.concatenate([x[:n], x[size : 2 * size - n]])
                m = fingerprints.bin_minima([np.unique(a), np.unique(b)])
                no = np.zeros(1, bool)
                err.append(fingerprints.likeness(m[:1], m[1:], no, no)[0] - n / (2 * size - n))
    assert abs(np.mean(err)) < 0.02 and np.std(err) < 0.07
    assert K.mix(np.arange(10, dtype=np.uint64)).size == 10


def test_sketch_merge_and_estimate():
    rng = np.random.default_rng(3)
    x = rng.integers(0, 2**63, 3000, dtype=np.int64).astype(np.uint64)
    a, b, union = near_dedup.registers([x[:2000], x[500:], x])
    assert (near_dedup.merge(a, b) == union).all()
    got = near_dedup.joint_similarity(a[None], b[None], np.array([2000.0]), np.array([2500.0]))[0]
    assert abs(got - 0.5) < 0.12


def test_empty_table(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    bench = spark.createDataFrame([], "item_id long, text string")
    assert substring_dedup.remove_repeats(none).count() == 0
    assert near_dedup.classes(none).count() == 0
    assert decontamination.scan(none, bench).count() == 0
    assert packing.pack(none).count() == 0
    assert fingerprints.with_edits(none).count() == 0
