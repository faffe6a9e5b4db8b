"""Queries at sizes and forms that their first plans did not get through."""

import datetime

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from twinfold.operators import baselines, near, rankcorr, setjoin, taxonomy, vecjoin
from twinfold.runtime import Workspace
from twinfold.streaming import arrivals

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["n6_shorter_base", "n6_fixed_base", "b1_all_pairs", "b12_bins"])
def test_pairs_are_entered_by_rare_ids(spark, name):
    plan = entry.queries()[name](spark, SF)._jdf.queryExecution().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan
    assert "element_at(array_intersect(" in plan  # one row a pair, at its first common id


def test_components_of_long_chains_of_copies(spark, tmp_path):
    rows = [(i, "the same text") for i in range(150)] + [(200, "other"), (201, "other"), (202, "alone"), (203, None), (204, None)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {r.doc_id: r.set_id for r in entry.queries()["op_recursive"](spark, str(tmp_path)).collect()}
    assert got == {i: 0 for i in range(150)} | {200: 200, 201: 200, 203: 203, 204: 203}


def test_special_values_come_from_documents(spark):
    n = {r.case_name: r.n for r in entry.queries()["c4_special_values"](spark, SF).collect()}
    assert n["same"] == n["reverse"] == n["all_tied"] > 1000 and n["one_term"] == 1


def test_a_side_all_tied_has_no_coefficient(spark):
    pairs = spark.range(300_007).select(F.col("id").cast("string").alias("term"), F.lit(1).cast("long").alias("x"), (F.col("id") % 11).alias("y"))
    assert rankcorr.spearman_ties(pairs).first().r is None


def test_sets_that_cannot_link_are_no_candidates(spark):
    rows = [(i, ["common"] + [f"w{i}_{k}" for k in range(20 + 3 * i)]) for i in range(30)] + [(100 + i, [f"v{k}" for k in range(40)] + [f"x{i}"]) for i in range(4)]
    ws = Workspace(spark, "t")
    ordered = setjoin.in_rarity_order(spark.createDataFrame(rows, "doc_id long, s array<string>"), ws)
    for base in ("longer", "shorter", "jaccard"):
        for passes in (1, 3):
            candidates = setjoin.candidate_links(ordered, 800, base, ws, passes)
            assert candidates.count() == 6  # before, also every pair with the common element
            assert setjoin.verified_links(candidates, ordered, 800, base, ws, passes).count() == 6


@pytest.mark.parametrize("base, permille", [("shorter", 800), ("longer", 800), ("jaccard", 500)])
def test_blocks_have_the_links_of_the_shuffled_join(spark, base, permille):
    docs = Workspace(spark, "t").keep(baselines.word_sets(spark.read.parquet(f"{SF}/documents.parquet"), 3), "words")
    odd = spark.createDataFrame([(9000 + i, [f"o{k}" for k in range(i % 7)] + ["the"]) for i in range(40)] + [(9100, []), (9101, [])], "doc_id long, s array<string>")
    ws = Workspace(spark, "t")
    ordered = setjoin.in_rarity_order(docs.unionByName(odd), ws)
    rows = lambda d: sorted(map(tuple, d.select("a", "b", "shared").collect()))
    want = rows(setjoin.verified_links(setjoin.candidate_links(ordered, permille, base, ws, 1), ordered, permille, base, ws, 1))
    for block in (1 << 22, 12_000):
        got = setjoin.block_links(ordered, permille, base, ws, block)
        assert rows(got) == want and len(want) > 10
        assert len(setjoin.blocks_of(ordered, block)) > (0 if block > 12_000 else 1)


def test_sets_are_not_shuffled_by_their_elements(spark):
    ws = Workspace(spark, "t")
    frame = spark.createDataFrame([(i, [f"w{k}" for k in range(i % 5, 40)]) for i in range(30)], "doc_id long, s array<string>")
    assert setjoin.set_pairs(frame, 800, "shorter", ws).count() == 435
    assert not any("candidates" in x or "wanted" in x for x in ws.written)


def test_minhash_copies_are_one_class(spark):
    rows = [(i, "one two three four five six seven eight nine ten") for i in range(60)] + [(100 + i, f"one two three four five six seven eight nine ten w{i}") for i in range(3)]
    docs = spark.createDataFrame(rows + [(200, None), (201, "too short")], "doc_id long, text string")
    got = baselines.minhash(docs)
    pairs = {(r.a, r.b): round(r.score, 4) for r in got.collect()}
    assert len(pairs) == got.count() and all(pairs[(a, b)] == 1.0 for a in range(60) for b in range(a + 1, 60))
    assert all(v in (1.0, 0.8571, 0.75) for v in pairs.values()) and max(max(p) for p in pairs) < 200
    assert all("/members" in f or "/links" in f for f in got.inputFiles())  # classes and links, not pairs of whole sets, are expanded


def test_spark_hash_is_sparks(spark):
    h = [5, -7, 1 << 62, -(1 << 63), 0]
    want = [r[0] for r in spark.createDataFrame([(x,) for x in h], "h long").select(F.xxhash64("h", F.lit(3))).collect()]
    assert baselines.spark_hash(np.array(h), 3).tolist() == want


def test_short_document_options_are_counted_one_by_one(spark):
    files = entry.queries()["w10_short_documents"](spark, SF).inputFiles()
    assert {f.split("/")[-2] for f in files} == {f"short_{x}" for x in ("unequal", "truncate", "pad", "pad_sentinel")}


def test_pairs_carry_no_gram_as_a_string(spark):
    docs = spark.createDataFrame([(1, "one two three four"), (2, "one two three four five"), (3, "a b"), (4, None)], "doc_id long, text string")
    f = taxonomy.features(docs)
    assert f.schema["grams"].dataType.simpleString() == "array<bigint>" and [len(r.grams) for r in f.orderBy("doc_id").collect()] == [2, 3, 0, 0]


def test_growth_writes_no_pairs(spark):
    files = entry.queries()["w11_growth"](spark, SF).inputFiles()
    assert files and not any("compared_" in f for f in files)  # before, a row for each pair of each share
    assert any("met_0" in f for f in files)


def vectors(copies=40, near=30, free=200):
    """doc_id to 60 ids, rarest first: copies, near copies, others that share a few ids."""
    rng = np.random.default_rng(5)
    base = np.sort(rng.choice(5000, 60, replace=False))
    rows = {i: base for i in range(0, 7 * copies, 7)}
    for i in range(near):
        rows[1000 + 11 * i] = np.sort(np.r_[rng.choice(base, 60 - i % 19, replace=False), 6000 + 60 * i + np.arange(i % 19)])
    return rows | {3000 + 13 * i: np.sort(rng.choice(5000, 60, replace=False)) for i in range(free)}


@pytest.mark.parametrize("block", [1 << 16, 50])
def test_growth_equals_brute_force(spark, block):
    rows = {k: {int(x) for x in v} for k, v in vectors().items()}
    got = spark.createDataFrame([(k, sorted(v)) for k, v in rows.items()] + [(9000, [1, 2, 3]), (9001, [])], "doc_id long, vec array<int>")
    heads = {k: set(sorted(v)[:13]) for k, v in rows.items()}
    want = {}
    for share in (250, 500, 1000):
        ids = sorted(k for k in rows if k % 1000 < share)
        two = [(a, b) for i, a in enumerate(ids) for b in ids[i + 1 :]]
        want[share] = (sum(bool(rows[a] & rows[b]) for a, b in two), sum(bool(heads[a] & heads[b]) for a, b in two), sum(len(rows[a] & rows[b]) >= 48 for a, b in two))
    out = vecjoin.shares_met(got, (250, 500, 1000), Workspace(spark, "t"), block=block)
    assert {r.share: (r.sharing, r.candidates, r.duplicates) for r in out.collect()} == want and want[1000][2] > 700


def test_meetings_come_in_bounded_parts(monkeypatch):
    monkeypatch.setattr(vecjoin, "HITS", 500)
    flat, ends = np.concatenate(list(vectors().values())), np.arange(len(vectors()) + 1) * 60
    x = vecjoin.indexed(flat, ends, 800, whole=True)
    parts = list(vecjoin.met(x["whole"], vecjoin.coded(x, flat), ends, np.diff(ends), 64))
    assert len(parts) > 10 and all(len(row) <= 500 or j == i + 1 for i, j, row, _ in parts)
    assert sum(len(row) for _, _, row, _ in parts) == sum(int(n) ** 2 for n in np.unique(flat, return_counts=True)[1])


@pytest.mark.parametrize("block", [1 << 16, 60])
def test_arrivals_meet_what_is_stored(spark, block):
    start, rows = datetime.datetime(2024, 1, 1), []
    for i, (k, v) in enumerate(vectors(copies=30, near=20, free=60).items()):
        rows.append((k, start + datetime.timedelta(days=i % 80), 100 + i % 40, [int(x) for x in v[: 60 - i % 3]], 1 + (i % 29 == 0)))
    rows += [(9000, start, 100, [], 1), (9001, start, 0, [1, 2], 1), (9002, None, 100, rows[0][3], 1)]
    ws = Workspace(spark, "t")
    signed = ws.keep(spark.createDataFrame(rows, arrivals.SIGNED).withColumn("batch", F.abs(F.hash("doc_id")) % 3), "signed")
    for n in (0, 1, 2):
        for _ in range(2):  # a repeated batch writes the same place
            arrivals.near_on_arrival(signed.filter(F.col("batch") == n), signed.filter(F.col("batch") < n) if n else None, ws, f"pairs/batch={n}", block=block)
    got = spark.read.parquet(ws.path("pairs")).select("a", "b", "shared")
    good = [r for r in rows if r[1] and r[2] and r[3]]
    want = set()
    for a, ta, la, va, xa in good:
        for b, tb, lb, vb, xb in good:
            k = len(set(va) & set(vb))
            if a < b and xa == xb and abs(ta - tb) <= datetime.timedelta(days=42) and abs(la - lb) * 1000 <= 200 * max(la, lb) and k * 1000 >= 800 * max(len(va), len(vb)):
                want.add((a, b, k))
    assert sorted(map(tuple, got.collect())) == sorted(want) and len(want) > 200


def test_near_pairs_on_arrival_keep_no_row_for_each_id(spark):
    files = entry.queries()["s4_near_pairs"](spark, SF).inputFiles()
    assert files and all("/pairs/batch=" in f for f in files)  # before, the sink of a join whose state held each prefix id in each bin


def test_sets_that_share_little_are_not_verified(monkeypatch):
    rng, sets = np.random.default_rng(3), []
    for i in range(60):  # a common id first in order, then ids of their own; every tenth is a near copy of the one before
        sets.append(np.r_[sets[-1][:-4], 10_000_000 + 10 * i + np.arange(4)] if i % 10 == 9 else np.r_[7, 1000 + np.sort(rng.choice(1 << 20, 99, replace=False))])
    flat, ends, cid = np.concatenate(sets), np.arange(61) * 100, np.arange(60)
    asked, slots = [], setjoin.slots
    monkeypatch.setattr(setjoin, "slots", lambda h, bits: (asked.append(len(h)) if bits == 16 else None, slots(h, bits))[1])
    got = setjoin.links_to_block(setjoin.block_index(cid, flat, ends, 700, "longer"), cid, flat, ends, 700, "longer")
    assert sorted(zip(*got)) == [(i - 1, i, 96) for i in range(9, 60, 10)]
    assert sum(asked) < 60 * 100 * 4  # before, the whole sets of all 1,770 pairs with the common id were looked at


@pytest.mark.parametrize("base, permille, tolerance", [("longer", 400, None), ("longer", 800, 200), ("truncate", 800, 200)])
def test_vectors_meet_block_by_block(spark, base, permille, tolerance):
    rows = [(k, 100 + i % 40, [int(x) for x in v[: 60 - 7 * (i % 8)]]) for i, (k, v) in enumerate(vectors(copies=30, near=20, free=60).items())]
    rows += [(9000, 100, []), (9001, 0, [1, 2]), (9002, 100, [3]), (9003, 100, [3]), (9004, 90, [3, 9])] + [(9100 + i, 100, [1, -1, -2, -3, -4]) for i in range(3)]
    sig = spark.createDataFrame(rows, "doc_id long, len long, vec array<int>").withColumn("pub_day", F.lit(1))
    want = sorted(map(tuple, near.pairs(sig, permille, base, len_tol_permille=tolerance, mode="cross").collect()))
    for block in (1 << 16, 40):
        ws = Workspace(spark, "t")
        got = near.block_pairs(sig, ws, permille, base, tolerance, block)
        assert sorted(map(tuple, got.collect())) == want and len(want) > 200
        assert any("met_0" in f for f in got.inputFiles())  # before, a shuffle of every candidate


@pytest.mark.parametrize("name", ["x_taxonomy_whole", "x_taxonomy_pairs"])
def test_types_come_from_bits_of_pairs(spark, tmp_path, name):
    long = " ".join(f"word{'abcdefgh'[k % 8]}{'klmnopqr'[k // 8]}" for k in range(64)).replace("word", "w")
    rows = [None, "", " ", "...", "!\n?", "...", "a", "a", "A", "a b", "b a", "a b c", "a b c d", "a b\nc d", "c d\na b", "c d\na b\ne f", "a b\na b", "a b\na b\nc d", "a\nb", "x a b c d"]
    rows += [long, long, long.upper(), long + " more", long + "\n" + long, "more\n" + long, long[:120], long[60:], long + " " + long[:60], " ".join(reversed(long.split())), long.replace("wa", "zz"), "more " + long, long + "\n...", long[:90] + "\n" + long[90:]]
    spark.createDataFrame([(i * 7, t, "en", "s1", len(t or "")) for i, t in enumerate(rows)], "doc_id long, text string, lang string, source string, n_chars long").coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    got = entry.queries()[name](spark, str(tmp_path))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    want = sorted(map(tuple, con.sql(entry.oracle_sql()[name]).fetchall()))
    assert sorted(map(tuple, got.select("a", "b", "type").collect())) == want and len({t for _, _, t in want}) > 3
    assert all("/met/" in f or "/about/" in f for f in got.inputFiles())  # before, also the documents, whose sets every pair carried
