"""The pipeline against plain versions of its stages, and each stage on awkward tables."""

import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tests.llm.test_operators import EDGE, brute_components, check_packing, encode_all

import corpus_pipeline as pipeline
from twinfold.llm import decontamination, pseudonyms, quality
from twinfold.llm.queries import KEY
from twinfold.runtime import Workspace, table

SF = "/root/testdata/sf0.001"
STAGE = dict(pipeline.STAGES)


def as_documents(spark, rows, extra=True):
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").repartition(3)
    return docs.withColumn("quality_score", F.lit("x")).withColumn("component_id", F.lit(1)).withColumn("pii", F.lit(2)).withColumn("sequence_id", F.lit(3)) if extra else docs


def test_stages_equal_plain_versions_and_compose(spark):
    ws = Workspace(spark, "t")
    docs = table(spark, SF, "documents")
    kept = {}
    for n, (name, stage) in enumerate(pipeline.STAGES):
        before = {(r.doc_id, r.text): r for r in docs.collect()}
        out = ws.keep(stage(spark, docs, SF), str(n))
        kept[name] = out.collect()
        if name == "quality":
            s = quality.Settings()
            model, _ = quality.train(docs, table(spark, SF, "labels"), s)
            scores = {r.doc_id: r.quality_score for r in quality.score(docs, model, s).select("doc_id", "quality_score").collect()}
            assert {r.doc_id for r in kept[name]} == {i for i, p in scores.items() if p >= s.threshold}
        elif name == "near_duplicates":
            found = brute_components([(i, t) for i, t in before])
            assert sorted(r.doc_id for r in kept[name]) == sorted(i for i, (_, root) in found.items() if i == root)
        elif name == "decontamination":
            leaks = {r.doc_id for r in decontamination.contaminations(docs, table(spark, SF, "benchmark"), Workspace(spark, "t")).collect()}
            assert {r.doc_id for r in kept[name]} == {i for i, _ in before} - leaks
        elif name == "pseudonyms":
            new = {r.doc_id: r.text for r in pseudonyms.pseudonymized(docs, KEY).collect()}
            assert {r.doc_id: r.text for r in kept[name]} == new and all(r.n_chars == len(r.text) for r in kept[name] if r.text and (r.doc_id, r.text) not in before)
        else:
            texts = {i: t for i, t in before}
            want = {i: np.array(ids, "<u4") for i, ids in zip(texts, encode_all(texts.values()))}
            check_packing(kept[name])
            pieces = {(r.doc_id, r.piece): r for r in kept[name]}
            assert len(pieces) == len(kept[name]) == sum(-(-len(x) // 4096) for x in want.values())
            assert all(r.ids_crc32 == zlib.crc32(want[d][4096 * p : 4096 * (p + 1)].tobytes()) for (d, p), r in pieces.items())
        if name != "packing":
            assert tuple(out.columns) == pipeline.COLUMNS
        docs = out
    rows = lambda x: sorted((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in x)
    assert rows(pipeline.run(spark, SF).collect()) == rows(kept["packing"])


@pytest.mark.parametrize("name", [n for n, _ in pipeline.STAGES])
def test_stages_on_awkward_rows(spark, name):
    rows = EDGE + [(10, "call 212-555-0123 now"), (10, "another text under the same id"), (11, "call 212-555-0123 now")]
    out = STAGE[name](spark, as_documents(spark, rows), SF)
    got = out.collect()
    ids = [r.doc_id for r in got]
    assert set(ids) <= {i for i, _ in rows}
    if name == "near_duplicates":
        assert sorted(map(str, ids)) == sorted(map(str, [1, 2, 3, 5, None, 6, 10, 10]))
    elif name in ("decontamination", "pseudonyms"):
        assert sorted(map(str, ids)) == sorted(str(i) for i, _ in rows)
    elif name == "packing":
        check_packing(got)
        assert len(got) == len(rows) - 2 + 2 * 8
    assert STAGE[name](spark, as_documents(spark, []), SF).count() == 0
