"""Plans and forms that have to hold at scale: one scan, no text in a shuffle, classes of copies, long chains."""

import re
import subprocess
import sys

import pytest
from pyspark.sql import functions as F

from twinfold.operators import cost, drift, exact, groups, near, rarity, setjoin
from twinfold.runtime import Workspace, table
from twinfold.streaming import arrivals

SF = "/root/testdata/sf0.001"


def plan_of(df):
    return df._jdf.queryExecution().toString()


def scans(df, name="documents"):
    return df._jdf.queryExecution().executedPlan().toString().count(f"/{name}.parquet")


def shuffled_columns(df):
    """Input columns of every exchange that is not the dealing out of a small scan."""
    text = df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    found = re.findall(r"\(\d+\) Exchange\nInput \[\d+\]: \[(.*?)\]\nArguments: (\w+)", text)
    return [cols for cols, how in found if how != "RoundRobinPartitioning"]


def test_texts_are_read_once(spark):
    docs = table(spark, SF, "documents")
    assert scans(rarity.term_listing(docs)) == 1
    t = rarity.rarity_table(docs)
    assert scans(t) == 0  # written listing
    assert scans(drift.rank_table(docs)) == 0
    size = t.count()
    for df in (exact.top_terms(docs, t, table_rows=size), near.signature(docs, t, table_rows=size)):
        assert scans(df) == 1
        assert shuffled_columns(df) and not any(re.search(r"\b(text|t)#", c) for c in shuffled_columns(df))


@pytest.mark.parametrize("base", ["longer", "shorter", "fixed", "truncate"])
def test_every_base_joins_by_prefix_and_loses_nothing(spark, base):
    docs = table(spark, SF, "documents")
    sig = Workspace(spark, "t").keep(near.signature(docs, rarity.rarity_table(docs)), "s")
    for options in ({}, {"date_window": 20}, {"len_tol_permille": None, "ratio_permille": 600}):
        got = near.pairs(sig, base=base, **options)
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, near.pairs(sig, base=base, mode="cross", **options).collect()))
        assert "CartesianProduct" not in plan_of(got) and "NestedLoop" not in plan_of(got)


@pytest.mark.parametrize("base, permille", [("jaccard", 500), ("shorter", 800), ("longer", 700)])
def test_set_pairs_equal_brute_force(spark, base, permille):
    docs = table(spark, SF, "documents").limit(120)
    sets = {r.doc_id: {w for w in (r.text or "").lower().split()} for r in docs.collect()}
    frame = spark.createDataFrame([(d, sorted(s)) for d, s in sets.items() if s], "doc_id long, s array<string>")
    want = set()
    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b]:
                k = len(sets[a] & sets[b])
                size = {"jaccard": len(sets[a] | sets[b]), "shorter": min(len(sets[a]), len(sets[b])), "longer": max(len(sets[a]), len(sets[b]))}[base]
                if k * 1000 >= permille * size:
                    want.add((a, b, k, len(sets[a]), len(sets[b])))
    assert {tuple(r) for r in setjoin.set_pairs(frame, permille, base).collect()} == want and want


def test_copies_are_one_class(spark):
    rows = [(i, 100, 50, list(range(60))) for i in range(400)] + [(1000 + i, 100, 50, list(range(5, 65))) for i in range(300)]
    sig = spark.createDataFrame(rows, "doc_id long, pub_day int, len long, vec array<int>")
    links, members = near.class_pairs(sig, date_window=42)
    assert links.count() == 3 and members.select("cid").distinct().count() == 2 and members.count() == 700
    assert near.pairs(sig, date_window=42).count() == 700 * 699 // 2


def test_leaders_of_long_chains(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(500)], "a long, b long")
    want = {i: (i if i % 2 == 0 else i - 1) for i in range(500)}  # 500 is left alone
    assert {r.doc_id: r.set_id for r in groups.star(chain, Workspace(spark, "t")).collect()} == want
    short = chain.filter("a < 24")
    rounds = groups.star(short, Workspace(spark, "t"), walk_edges=3)
    assert {r.doc_id: r.set_id for r in rounds.collect()} == {i: want[i] for i in range(24)}
    assert groups.star(chain.limit(0), Workspace(spark, "t")).count() == 0


def test_metadata_has_no_part_in_signatures(spark):
    docs = table(spark, SF, "documents")
    other = docs.withColumn("lang", F.lit("xx")).withColumn("source", F.lit("none")).withColumn("n_chars", F.lit(1).cast("long"))
    t = Workspace(spark, "t").keep(rarity.rarity_table(docs), "table")
    rows = lambda d: sorted(map(str, d.collect()))
    assert rows(near.signature(docs, t)) == rows(near.signature(other, t))
    assert rows(exact.signature(docs, t)) == rows(exact.signature(other, t))


def test_overflow_and_cost(spark):
    d = spark.createDataFrame([(8250, 800, [1, 2]), (70000, 5, []), (1, 70000, [2]), (1, 2, [16_777_216]), (1, 2, [-4])], "pub_day int, len int, vec array<int>")
    assert [r.o for r in d.select(near.overflow(F.col("pub_day"), F.col("len"), F.col("vec")).alias("o")).collect()] == [False, True, True, True, True]
    n, spent = cost.job_cost(spark, lambda: spark.range(20000).groupBy((F.col("id") % 100).alias("k")).count().count())
    assert n == 100 and spent["seconds"] > 0 and spent["stages"] >= 2 and spent["shuffle_bytes"] > 0 and spent["spilled_bytes"] == 0


def test_overlapping_databases_count_a_document_once(spark):
    docs = spark.createDataFrame([(1, "alpha beta beta"), (2, "alpha"), (3, "gamma")], "doc_id long, text string")
    both = [rarity.document_terms(d, "doc_id") for d in (docs.filter("doc_id < 3"), docs.filter("doc_id > 1"))]
    got = {r.term: (r.df, r.cf) for r in rarity.merge_listings(*both, disjoint=False, key="doc_id").collect()}
    assert got == {"alpha": (2, 2), "beta": (1, 2), "gamma": (1, 1)}


def test_versions_are_not_mixed(spark):
    sig = lambda *rows: spark.createDataFrame(rows, "doc_id long, len long, key string, table_version int")
    with pytest.raises(ValueError, match="versions"):
        arrivals.matched(sig((1, 5, "k", 2)), sig((2, 5, "k", 1)))
    assert [tuple(r) for r in arrivals.matched(sig((1, 5, "k", 2)), sig((2, 5, "k", 1), (3, 5, "k", 2))).collect()] == [(1, 3, 2)]


def test_work_folders(spark):
    ws = Workspace(spark, "t")
    a, b = ws.keep(spark.range(3), "x"), ws.keep(spark.range(5), "x")
    assert a.count() == 3 and b.count() == 5
    out = ws.finish(a.union(b))
    assert out.count() == 8 and ws.written == {"result"}


@pytest.mark.parametrize("missing", ["xxhash", "twinfold.llm", "corpus_pipeline"])
def test_entry_without_optional_parts(missing):
    code = f"import sys; sys.modules[{missing!r}] = None; import __spark_entry__ as e; q = e.queries(); print(len(q), 'pipeline' in q, 't8_rarity_table' in q)"
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, timeout=120, cwd=__file__.rsplit("/tests/", 1)[0])
    assert out.stdout.split()[1:] == ["False", "True"], out.stderr
