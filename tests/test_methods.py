"""Worked cases, exact baselines and measures of the duplicate methods."""

import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from twinfold.functions import text as tx
from twinfold.functions.text import TokenRules
from twinfold.operators import baselines, drift, evaluate, exact, groups, near, present, rankcorr, rarity, search, taxonomy
from twinfold.operators.components import connected_components
from twinfold.plans import methods
from twinfold.runtime import Workspace, table


def docs_of(spark, texts):
    return spark.createDataFrame([(i, t, "en", "src1", len(t or "")) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")


def test_token_rules(spark):
    d = docs_of(spark, ["don't 3M U.S. AT&T a/b ab élan naïve!", "", None])
    terms = lambda kind: [r.term for r in tx.explode_tokens(d, TokenRules(kind)).orderBy("doc_id", "pos").collect()]
    assert terms("all") == ["don't", "3m", "u.s", "at&t", "a/b", "ab", "élan", "naïve"]
    assert terms("alpha") == ["élan", "naïve"]
    assert terms("alnum_plus") == ["don't", "u.s", "at&t", "a/b", "élan", "naïve"]
    assert [r.n for r in d.orderBy("doc_id").select(tx.body_length("text").alias("n")).collect()] == [8, 0, 0]


@pytest.mark.parametrize("df, value", [(5, 0.8923), (6, 0.8801), (20, 0.7996)])
def test_idf_values(spark, df, value):
    assert spark.range(1).select(rarity.normalized_idf(F.lit(df), 3_100_000).alias("x")).first().x == pytest.approx(value, abs=1e-4)


def test_idf_of_a_term_in_every_document(spark):
    x = spark.range(1).select(rarity.normalized_idf(F.lit(3_100_000), 3_100_000).alias("x")).first().x
    assert 0 < x < 1e-6


def test_term_ids_are_dense_in_order_of_rarity(spark, sf):
    t = rarity.rarity_table(table(spark, sf, "documents")).select("df", "term", "term_id").collect()
    ordered = sorted(t, key=lambda r: (r.df, r.term))
    assert [r.term_id for r in ordered] == list(range(1, len(t) + 1)) and len(t) == 1524


def test_spearman_equals_pearson_of_midranks(spark):
    rng = np.random.default_rng(1)
    rows = [(f"t{i}", int(a), int(b)) for i, (a, b) in enumerate(rng.integers(5, 15, (200, 2)))]
    p = spark.createDataFrame(rows, "term string, x long, y long")
    assert rankcorr.spearman_ties(p).first().r == pytest.approx(rankcorr.pearson_midrank(p).first().r, abs=1e-12)


def test_high_correlation_but_fragile_signatures(spark):
    sf = "/root/testdata/sf0.01"
    docs = table(spark, sf, "documents")
    ranks = {r.period: r for r in drift.rank_table(docs, ("alpha",)).collect()}
    assert ranks["aug-sep"].n == 7597 and ranks["aug-sep"].r == pytest.approx(0.98173, abs=1e-5)
    sample = docs.filter(drift.member("aug") & F.col("lang").isin("en", "fr", "de")).select("doc_id", "lang", "text")
    s = {(r.period, r.k): r.unchanged / r.total for r in drift.survival(docs, drift.snapshot_counts(docs), drift.snapshot_sizes(docs), sample).filter("domain = 'all'").collect()}
    for period in ("aug-sep", "sep-oct", "aug-oct"):
        assert s[period, 1] > s[period, 6] > s[period, 30]
    assert s["aug-oct", 1] < s["aug-sep", 1]


VOCAB = [f"{a}{b}{c}{d}" for a, b, c, d in itertools.product("klmn", "aeio", "rst", "uy")]


def corpus(spark):
    rng = np.random.default_rng(3)
    base = [list(rng.choice(VOCAB, 60, replace=False)) for _ in range(20)]
    return docs_of(spark, [" ".join(b) for b in base] + [" ".join(base[0]), " ".join(["zz"] + base[1]), " ".join(base[2][:-5])])


def test_exact_keys(spark):
    d = corpus(spark)
    t = rarity.rarity_table(d, min_count=2)
    sig = {r.doc_id: r for r in exact.signature(d, t, max_idf=None, offset_mode="absolute").collect()}
    assert sig[0].key == sig[20].key and sig[0].len == sig[20].len and len(sig[0].key) == 40
    assert sig[1].key != sig[21].key  # one token before all terms moves every position
    rel = {r.doc_id: r for r in exact.signature(d, t, max_idf=None).collect()}
    assert rel[1].key == rel[21].key and rel[21].len == rel[1].len + 1
    assert {tuple(sorted((r.a, r.b))) for r in exact.gated_pairs(exact.signature(d, t, max_idf=None), 20).collect()} >= {(0, 20), (1, 21)}
    short = exact.signature(docs_of(spark, ["only few", None]), t, max_idf=None).collect()
    assert [r.key for r in short] == [None, None]


@pytest.mark.parametrize("n, ratio", [(60, 800), (30, 800), (60, 600)])
def test_prefix_equals_all_pairs(spark, sf, n, ratio):
    d = table(spark, sf, "documents")
    sig = Workspace(spark, "t").keep(near.signature(d, rarity.rarity_table(d), n), "s")
    rows = lambda **o: {tuple(r) for r in near.pairs(sig, ratio, n=n, **o).collect()}
    assert rows() == rows(mode="cross") and rows(len_tol_permille=None) == rows(mode="cross", len_tol_permille=None)
    assert rows(date_window=42) == rows(mode="cross", date_window=42) == rows(mode="bins", date_window=42)


def test_prefix_plan_has_no_nested_loop(spark, sf):
    d = table(spark, sf, "documents")
    sig = Workspace(spark, "t").keep(near.signature(d, rarity.rarity_table(d)), "s")
    plan = near.pairs(sig)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_scan_reads_only_what_it_needs(spark, sf):
    plan = table(spark, sf, "documents").filter(F.col("n_chars").between(1, 5)).select("doc_id", "n_chars")._jdf.queryExecution().toString()
    assert "ReadSchema: struct<doc_id:bigint,n_chars:bigint>" in plan and "GreaterThanOrEqual(n_chars,1)" in plan


def test_comparison_counts(spark):
    a = list(range(1, 61))
    cases = {"equal": (a, 48, True), "disjoint": (list(range(101, 161)), 13, False), "48": (a[:48] + list(range(200, 212)), 48, True), "47": (a[:47] + list(range(200, 213)), 60, False)}
    d = spark.createDataFrame([(k, a, v[0]) for k, v in cases.items()], "k string, a array<int>, b array<int>")
    for r in d.select("k", near.compare(F.col("a"), F.col("b")).alias("c")).collect():
        assert (r.c.compared, r.c.decision) == cases[r.k][1:]


def test_pack_round_trip(spark):
    d = spark.createDataFrame([(8250, 800, list(range(1, 61))), (70000, 70000, []), (1, 2, [16_777_215])], "pub_day int, len int, vec array<int>")
    rows = d.select(near.pack(F.col("pub_day"), F.col("len"), F.col("vec")).alias("p")).select("p", near.unpack(F.col("p")).alias("u")).collect()
    assert [len(r.p) for r in rows] == [184, 4, 7]
    assert (rows[0].u.pub_day, rows[0].u.len, rows[0].u.vec) == (8250, 800, list(range(1, 61))) and rows[1].u.len == 65535 and rows[2].u.vec == [16_777_215]


def test_edges_of_windows(spark):
    v = list(range(1, 61))
    s = spark.createDataFrame([(1, 0, 100, v), (2, 42, 80, v), (3, 43, 100, v), (4, 0, 79, v)], "doc_id long, pub_day int, len long, vec array<int>")
    assert {(r.a, r.b) for r in near.pairs(s, date_window=42).collect()} == {(1, 2), (2, 3), (2, 4)}
    assert (1, 3) in {(r.a, r.b) for r in near.pairs(s, date_window=84).collect()}


def test_sets_do_not_chain(spark):
    p = spark.createDataFrame([(1, 2), (2, 3)], "a long, b long")
    ws = Workspace(spark, "t")
    assert sorted(tuple(r) for r in groups.star(p, ws).collect()) == [(1, 1), (2, 1)]
    assert sorted(tuple(r) for r in groups.components(p, ws).collect()) == [(1, 1), (2, 1), (3, 1)]
    res = spark.createDataFrame([(7, i, d) for i, d in enumerate((1, 2, 3), 1)], "query_id long, rank int, doc_id long")
    lead = groups.leader_sets(res, p.withColumn("query_id", F.lit(7).cast("long")))
    assert {r.doc_id: r.lead for r in lead.collect()} == {1: 1, 2: 1, 3: 3}
    assert [r.is_clique for r in groups.cliques(p, Workspace(spark, "t")).collect()] == [False]


def test_components_of_long_chains(spark):
    e = spark.range(200).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v")).unionByName(spark.createDataFrame([(1000, 1001)], "u long, v long"))
    roots = {r.node: r.root for r in connected_components(e, Workspace(spark, "t")).collect()}
    assert roots == {**{i: 0 for i in range(1, 201)}, 1001: 1000}
    assert connected_components(e.limit(0), Workspace(spark, "t")).count() == 0


def test_nested_display(spark):
    rows = [(1, r, r, lead) for r, lead in ((1, 1), (2, 2), (3, 3), (4, 1), (5, 2), (6, 2))]
    s = spark.createDataFrame(rows, "query_id long, rank int, doc_id long, lead long")
    shown = present.nested(s).orderBy("display_pos").collect()
    assert [r.doc_id for r in shown] == [1, 4, 2, 5, 6, 3] and [r.indent for r in shown] == [0, 1, 0, 1, 1, 0]
    assert sorted(r.doc_id for r in present.suppressed(s).collect()) == [4, 5, 6]


def test_six_types(spark):
    base = "\n".join(" ".join(VOCAB[i * 12 : i * 12 + 12]) for i in range(4))
    more = base.replace("\n", "\nentirely new paragraph text here\n", 1)
    words = base.split(" ")
    inserted = " ".join(words[:10] + ["added"] + words[10:])
    d = docs_of(spark, [base, base, base + " extra words at the end", more, inserted, "something else altogether"])
    p = spark.createDataFrame([(0, 1, 1.0), (0, 2, 0.9), (0, 3, 0.9), (0, 4, 0.9), (0, 5, 0.5), (1, 5, 0.1)], "a long, b long, share double")
    assert {(r.a, r.b): r.type for r in taxonomy.classify(p, d).collect()} == {(0, 1): "exact", (0, 2): "excerpt", (0, 3): "elaboration", (0, 4): "insertion", (0, 5): "focus", (1, 5): "other"}


def test_census_types_do_not_need_a_shared_vector(spark):
    long = " ".join(f"w{i}" for i in range(2000))
    texts = [long, " ".join(f"w{i}" for i in range(300)), "12 34", "12 34", "x y z", long + " more"]
    docs = docs_of(spark, texts)
    vecs = [list(range(60)), list(range(9)) + list(range(100, 151)), [], [], list(range(200, 230)), list(range(60))]
    sig = spark.createDataFrame(list(enumerate(vecs)), "doc_id long, vec array<int>")
    results = spark.createDataFrame([(q, d) for q, ds in ((1, range(5)), (2, (0, 1))) for d in ds], "query_id long, doc_id long")
    got = {(r.query_id, r.a, r.b): r.type for r in methods.typed_in_results(results, sig, docs, Workspace(spark, "t"), "x").collect()}
    assert len(got) == 11 and {k: v for k, v in got.items() if v != "other"} == {(1, 0, 1): "excerpt", (2, 0, 1): "excerpt", (1, 2, 3): "exact"}


def test_agreement_measures(spark):
    s = lambda rows: spark.createDataFrame(rows, "query_id long, lead long, doc_id long")
    found, truth = s([(1, 1, 1), (1, 1, 2), (1, 5, 5), (1, 5, 6), (2, 9, 9)]), s([(1, 1, 1), (1, 1, 2), (1, 1, 3), (2, 4, 4), (2, 4, 5)])
    assert tuple(evaluate.agreement(found, truth).first()) == (1, 1, 1)
    assert tuple(evaluate.agreement(found, truth, "exact").first()) == (0, 2, 2)
    assert tuple(evaluate.agreement(found, truth, "pairs").first()) == (1, 3, 1)
    r = evaluate.precision_recall(spark.createDataFrame([(86, 2, 3)], "agree long, misses long, over long")).first()
    assert r.recall == pytest.approx(86 / 88) and r.precision == pytest.approx(86 / 89)
    pairs = lambda *x: spark.createDataFrame([(a, a + 1) for a in x], "a long, b long")
    final, raw = evaluate.arbitrate(pairs(1, 2), pairs(2, 3), pairs(3))
    assert sorted(r.a for r in final.collect()) == [2, 3] and tuple(raw.first())[:2] == (1, 2)


def test_minhash_finds_most_of_the_resemblance_join(spark, sf):
    d = table(spark, sf, "documents")
    exact_pairs = {(r.a, r.b) for r in baselines.resemblance(d).collect()}
    found = {(r.a, r.b) for r in baselines.minhash(d).collect()}
    assert found <= exact_pairs and len(found) >= 0.85 * len(exact_pairs)


def test_search(spark):
    d = docs_of(spark, ["natural gas storage at an all time low", "gas natural", "the natural order of gas"])
    ids = lambda ast: sorted(r.doc_id for r in search.boolean(d, ast).collect())
    assert ids(("phrase", "natural", "gas")) == [0] and ids(("near", "natural", "gas", 3)) == [0, 1, 2] and ids(("prefix", "stor")) == [0]
    assert ids(("and", ("word", "gas"), ("word", "order"))) == [2] and ids(("or", ("word", "low"), ("word", "order"))) == [0, 2]


def test_results_do_not_depend_on_partitions(spark, sf):
    d = table(spark, sf, "documents")
    out = []
    for n in (1, 13):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        out.append(sorted(map(str, exact.signature(d.repartition(n), rarity.rarity_table(d)).collect())))
    spark.conf.set("spark.sql.shuffle.partitions", 8)
    assert out[0] == out[1]


def test_union_of_listings(spark, sf):
    d = table(spark, sf, "documents")
    parts = [rarity.term_listing(d.filter(f"doc_id % 3 = {i}")) for i in range(3)]
    merged, whole = (sorted(map(tuple, x.collect())) for x in (rarity.merge_listings(*parts), rarity.term_listing(d).select("term", "df", "cf")))
    assert merged == whole and math.isclose(sum(r[2] for r in whole), sum(r[2] for r in merged))
