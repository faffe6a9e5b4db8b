"""Cases the operators must not lose: repeated ids, other writers, control strings, clashing columns, twins in plain Python."""

import base64
import gzip
import hashlib
import io
import json
import math
import re
import zipfile
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from tests.llm.test_operators import brute_run, check_packing, docs_of, encode_all, luhn, shingles

from twinfold.llm import archives, chat, decontamination, packing, pseudonyms, quality, secrets, token_files, tokens
from twinfold.llm.jaccard_join import JaccardJoin
from twinfold.llm.tokens import PieceTokenizer, vocabulary_path
from twinfold.runtime import Workspace, table

SF = "/root/testdata/sf0.001"


# ---- op1


def test_jaccard_join_of_one_id_with_several_texts(spark):
    base = [f"w{i}" for i in range(60)]
    other = [f"v{i}" for i in range(60)]
    rows = [(7, " ".join(base)), (7, " ".join(other)), (9, " ".join(base[:58] + ["x", "y"])), (8, " ".join(["z", *other[1:]])), (5, " ".join(f"u{i}" for i in range(30)))]
    got = sorted((r.doc_id, r.n_shingles, r.component_id) for r in JaccardJoin(docs_of(spark, rows), Workspace(spark, "t")).components().collect())
    assert got == [(5, 26, 5), (7, 56, 7), (7, 56, 7), (8, 56, 7), (9, 56, 7)]


# ---- op4


def test_archives_keep_every_payload_of_repeated_ids(spark, tmp_path):
    rows = [(0, "c"), (1, "a"), (2, "a"), (2, "b"), (2, "c"), (0, "c")]
    pages = spark.createDataFrame([(i, "u", h) for i, h in rows], "page_id long, url string, html string").repartition(2)
    ws = Workspace(spark, "t")
    got = archives.read_records(archives.package_index(spark, archives.write_packages(pages, "file://" + str(tmp_path / "p"), ws))).collect()
    digest = {archives.sha1_base32(h.encode()): h for _, h in rows}
    assert {str((r.page_id, digest[r.payload_digest], r.record_type, r.refers_to)) for r in got} == set(map(str,
        [(0, "c", "response", None), (1, "a", "response", None), (2, "a", "revisit", 1), (2, "b", "response", None), (2, "c", "revisit", 0)]))
    assert {bytes(r.payload).decode() for r in got if r.record_type == "response"} == {"a", "b", "c"}
    assert sorted((r.page_id, digest[r.payload_digest]) for r in got) == sorted(rows)
    assert all((r.refers_to is None) == (r.record_type == "response") for r in got) and {(r.page_id, digest[r.payload_digest]): r.refers_to for r in got if r.refers_to is not None} == {(2, "a"): 1, (2, "c"): 0}


def foreign_record(n, kind="response"):
    page = f"<p>page {n}</p>".encode()
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html\r\n\r\n" + page
    head = f"WARC/1.0\r\nWARC-Type: {kind}\r\nWARC-Record-ID: <urn:uuid:{n}>\r\nWARC-Target-URI: http://h/{n}\r\ncontent-type: application/http; msgtype=response\r\nContent-Length: {len(block)}\r\n\r\n"
    return head.encode() + block + b"\r\n\r\n", page


@pytest.mark.parametrize("index", ["json", "legend", "none"])
def test_archives_of_other_writers(spark, tmp_path, index):
    """Two archives, one of them plain, named by a gzipped and a deflated index, or by none."""
    records = [foreign_record(n) for n in range(40)]
    members, lines, legend = {}, [], [" CDX N b a S V g"]
    for name, part in (("archive/one.warc.gz", range(25)), ("archive/two.warc", range(25, 40))):
        data = b""
        for n in part:
            blob = gzip.compress(records[n][0]) if name.endswith(".gz") else records[n][0]
            lines.append(f'h,{n})/ 20200101 {json.dumps({"offset": str(len(data)), "length": str(len(blob)), "filename": name.split("/")[1]})}')
            legend.append(f"h,{n})/ 20200101 http://h/{n} {len(blob)} {len(data)} {name.split('/')[1]}")
            data += blob
        members[name] = data
    path = tmp_path / "x.wacz"
    with zipfile.ZipFile(path, "w", zipfile.ZIP_STORED) as z:
        for name, data in members.items():
            z.writestr(name, data)
        if index == "json":
            z.writestr("indexes/a.cdx.gz", gzip.compress("\n".join(lines[:30]).encode()))
            z.writestr("indexes/b.cdxj", "\n".join(lines[30:]), compress_type=zipfile.ZIP_DEFLATED)
        elif index == "legend":
            z.writestr("indexes/a.cdx", "\n".join(legend))
        z.writestr("datapackage.json", "{}")
    manifest = spark.createDataFrame([("file://" + str(path),)], "package string")
    found = archives.package_index(spark, manifest)
    got = {r.url: r for r in archives.read_records(found).collect()}
    assert len(got) == 40 and all(bytes(got[f"http://h/{n}"].payload) == page for n, (_, page) in enumerate(records))
    assert got["http://h/3"].record_id == "<urn:uuid:3>" and got["http://h/3"].page_id is None and got["http://h/3"].payload_digest == base64.b32encode(hashlib.sha1(records[3][1]).digest()).decode()


# ---- op5


def test_chat_paths_of_trees(spark):
    schema = "conv_id long, node long, parent long, score double, role string, text string"
    rows = [(1, 1, None, 0.0, "user", "q"), (1, 2, 1, 1.0, "assistant", "a"), (1, 3, 1, 1.0, "assistant", "b"), (1, 4, 3, 0.0, "user", "c"),
            (2, 10, 11, 0.0, "user", "ring"), (2, 11, 10, 0.0, "user", "ring"), (2, 12, 11, 5.0, "user", "above a ring"), (3, 20, None, 0.0, "user", "alone")]
    nodes = spark.createDataFrame(rows, schema)
    got = chat.chunk_digests(chat.format_conversations(nodes, Workspace(spark, "t"), keep=2)).collect()
    turns = lambda *x: hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in x).encode()).hexdigest()
    assert {(r.conv_id, r.path): (r.n_turns, r.turns_sha256) for r in got} == {
        (1, 1): (2, turns(("user", "q"), ("assistant", "a"))), (1, 2): (3, turns(("user", "q"), ("assistant", "b"), ("user", "c"))), (3, 1): (1, turns(("user", "alone")))}
    assert chat.chunk_digests(chat.format_conversations(nodes.limit(0), Workspace(spark, "t"))).count() == 0


# ---- tokens, op6, op9


def test_tokens_equal_the_library_on_random_texts():
    from tokenizers import Tokenizer

    rng = np.random.default_rng(11)
    bits = ["<|endoftext|>", "<|EndOfText|>", "<|ENDOFTEXT|>", "<|startoftext|>", "<|StartOfText|>", "<|endoftext", "|>", " ", "\n", "\t", "Don't", "ÉCOLE", "é", "Σας", "x.", ",", "9", "%%%", "(", "_", "-", "é,", "日本", " ", "\x85", "İ", "'S", "ab", "AB"]
    for name in ("word_bpe_49k.json", "byte_bpe_50k.json"):
        lib, own = Tokenizer.from_file(vocabulary_path(name)), PieceTokenizer(vocabulary_path(name), limit=50)
        assert own.known_kind == (name == "word_bpe_49k.json")
        for _ in range(4000):
            text = "".join(rng.choice(bits, rng.integers(1, 12)))
            assert np.frombuffer(own(text.encode()), "<u4").tolist() == lib.encode(text, add_special_tokens=False).ids, repr(text)


def test_token_file_starts_are_places_in_the_file(spark, tmp_path):
    rng = np.random.default_rng(2)
    rows = [(3, " ".join(rng.choice(["a", "bb", "c d"], rng.integers(1, 9)))) for _ in range(300)] + [(i, "x y") for i in range(6)] + [(None, "n")]
    path = "file://" + str(tmp_path / "t")
    token_files.write_token_files(docs_of(spark, rows), path, vocabulary_path(), partitions=4)
    digests = token_files.token_digests(spark, path, Workspace(spark, "t")).collect()
    assert len({r.segment for r in token_files.read_token_files(spark, path).filter("doc_id = 3").select("segment").distinct().collect()}) > 1
    at, want = 0, []
    for r in sorted(token_files.read_token_files(spark, path).collect(), key=lambda r: (r.segment, r.place)):
        want.append((r.doc_id, at, len(r.ids), zlib.crc32(np.array(r.ids, "<u4").tobytes())))
        at += len(r.ids)
    assert sorted(want, key=str) == sorted(((r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in digests), key=str)
    assert [d for d, *_ in want] == sorted((d for d, *_ in want), key=lambda d: -1 if d is None else d)


def test_token_files_prune_by_row_index_and_bloom_filter(spark, tmp_path):
    path = "file://" + str(tmp_path / "t")
    token_files.write_token_files(docs_of(spark, [(2 * i, f"text {i}") for i in range(12000)]), path, vocabulary_path(), partitions=1)

    def read(where):
        df = token_files.read_token_files(spark, path, where)
        rows = df.collect()
        plan = df._jdf.queryExecution().executedPlan()
        leaf = plan.collectLeaves().apply(0)
        return len(rows), leaf.metrics().apply("numOutputRows").value()

    found, scanned = read(F.col("doc_id") == 2000)
    assert found == 1 and 0 < scanned <= 4096  # of 12,000: other row groups are skipped by their least and largest id
    found, scanned = read((F.col("doc_id") == 2001))
    assert found == 0 and scanned == 0  # between least and largest: only the Bloom filter can tell


def test_packing_of_pieces_that_never_share_a_sequence(spark):
    rows = [(i, i, 0, 0, 60, 0) for i in range(400)] + [(1000 + i, 1000 + i, 0, 0, 30, 0) for i in range(10)]
    pieces = spark.createDataFrame(rows, packing.PIECES)
    got = packing.pack(pieces, Workspace(spark, "t"), capacity=100, pieces_per_task=50).collect()
    assert len(got) == 410 and 400 <= check_packing(got, 100) <= 410


# ---- op3


def test_quality_columns_that_clash_give_way(spark):
    docs = docs_of(spark, [(1, "a b c"), (2, None)]).withColumn("quality_score", F.lit("x")).withColumn("Text_Score", F.lit(7))
    model, _ = quality.train(docs, spark.createDataFrame([(1, 1), (2, 0)], "doc_id long, quality int"))
    out = quality.score(docs, model)
    assert sorted(c.lower() for c in out.columns) == sorted([*(c.lower() for c in docs.columns if c.lower() not in quality.OUTPUTS), *quality.OUTPUTS])
    assert all(0 <= r.quality_score <= 1 and 0 <= r.text_score <= 1 for r in out.select(*quality.OUTPUTS).collect())


def test_quality_scores_of_features_equal_those_of_texts(spark):
    docs, labels, s = table(spark, SF, "documents"), table(spark, SF, "labels"), quality.Settings()
    ws = Workspace(spark, "t")
    featured = ws.keep(quality.features(docs, s), "f")
    model, _ = quality.train(docs, labels, s, ws, featured)
    a = {r.doc_id: r.quality_score for r in quality.score_features(featured, model).collect()}
    b = {r.doc_id: r.quality_score for r in quality.score(docs, model, s).select("doc_id", "quality_score").collect()}
    assert a.keys() == b.keys() and all(abs(a[i] - b[i]) < 1e-4 for i in a)


# ---- op7


def test_decontamination_equals_brute_force_on_whole_tables(spark):
    docs, items = table(spark, SF, "documents"), table(spark, SF, "benchmark")
    words = lambda t: re.findall(rb"[0-9a-z\x80-\xff]+", (t or "").encode().lower())
    texts = {r.doc_id: words(r.text) for r in docs.collect()}
    asked = {r.item_id: words(r.text) for r in items.collect()}
    want = {}
    for d, x in texts.items():
        at = {}
        for i, w in enumerate(x):
            at.setdefault(w, []).append(i)
        for k, y in asked.items():
            near = {}
            for j, w in enumerate(y):
                for i in at.get(w, ()):
                    near[i - j] = near.get(i - j, 0) + 1
            best = 0
            for g, n in near.items():
                if n >= 13:
                    a, b = max(0, g), min(len(x), len(y) + g)
                    best = max(best, brute_run(x[a:b], y[a - g : b - g], 13) if b - a < 200 else 0)
            if best:
                want[d, k] = best
    got = {(r.doc_id, r.item_id): r.equal for r in decontamination.contaminations(docs, items, Workspace(spark, "t")).collect()}
    assert got == want and want


def test_decontamination_of_repeated_rows_and_extra_columns(spark):
    item = " ".join(f"v{i}" for i in range(30))
    docs = docs_of(spark, [(1, "a " + item), (1, "a " + item), (1, "clean words here"), (None, item), (2, "clean")]).withColumn("item_id", F.lit(3)).withColumn("hash", F.lit("x"))
    items = spark.createDataFrame([(1, item, "z")], "item_id long, text string, pos string")
    left = decontamination.decontaminated(docs, items, Workspace(spark, "t"))
    assert left.columns == docs.columns and sorted((r.doc_id, r.text) for r in left.collect()) == [(1, "clean words here"), (2, "clean")]


# ---- op8


def tail(z):
    z = max(min(z, 9.0), -9.0)
    return 1 / (1 + math.exp(1.5976 * z + 0.070566 * z**3))


def plain_measure(body):
    """The battery's measure of one token, step by step."""
    name = next((k for k, a in secrets.ALPHABETS.items() if set(body) <= set(a)), None)
    if name is None:
        return None
    alphabet = secrets.ALPHABETS[name]
    m, n = len(alphabet), len(body)
    x = [alphabet.index(c) for c in body]
    sizes = secrets.class_sizes(alphabet)
    sizes = sizes if len(sizes) > 1 else [m // 2, m - m // 2]
    chi, low = 0.0, 0
    for s in sizes:
        want = n * s / m
        chi += (sum(low <= v < low + s for v in x) - want) ** 2 / want
        low += s
    df = len(sizes) - 1
    p = [tail(((chi / df) ** (1 / 3) - (1 - 2 / (9 * df))) / math.sqrt(2 / (9 * df)))]
    up = [2 * v >= m for v in x]
    h, runs = sum(up), 1 + sum(a != b for a, b in zip(up, up[1:]))
    both = 2.0 * h * (n - h)
    if h in (0, n):
        p.append(2.0 ** (1 - n))
    elif both <= n:
        p.append(1.0)
    else:
        p.append(2 * tail(abs((runs - (both / n + 1)) / math.sqrt(both * (both - n) / (n * n * (n - 1))))))
    mean = sum(x) / n
    spread = sum((v - mean) ** 2 for v in x)
    lag = sum((a - mean) * (b - mean) for a, b in zip(x, x[1:]))
    p.append(2.0 ** (1 - n) if spread == 0 else 2 * tail(abs(lag / spread * math.sqrt(n))))
    return max(0.0, -sum(math.log(max(v, 1e-12)) for v in p))


def test_secrets_battery_equals_its_plain_twin(spark):
    rng = np.random.default_rng(8)
    tokens = ["".join(rng.choice(list(a), rng.integers(2, 70))) for a in secrets.ALPHABETS.values() for _ in range(30)] + ["aaaaaaaaaaaaaaaa", "0000000000000000", "thanbleshaningtionnt", "AbAbAbAbAbAbAbAb==", "a/b-c"]
    rows = secrets.battery(spark.createDataFrame([(t,) for t in tokens], "value string")).select("value", "half").collect()
    got = {r.value: r.half for r in rows}
    for t in tokens:
        want = plain_measure(t.rstrip("="))
        assert (t not in got) if want is None else abs(got[t] - want) < 1e-6, t


def test_secrets_cut_follows_the_rule():
    rng = np.random.default_rng(4)
    for _ in range(50):
        counts = [(e, b, int(x), bool(p), int(rng.integers(1, 40))) for e in ("hex", "base64") for b in (7, 8) for x in rng.choice(60, 12, replace=False) for p in (True, False)]
        counts = [c for c in counts if c[0] == "base64" or not c[3] or c[4] < 3]  # few ordinary tokens under hex
        got = secrets.cutoffs(counts, 0.05)
        for enc in ("hex", "base64"):
            for band in (7, 8):
                null = [x for e, b, x, p, n in counts if (e, b) == (enc, band) and p for _ in range(n)]
                if len(null) < 19:
                    null = [x for e, b, x, p, n in counts if b == band and p for _ in range(n)]
                tested = [x for e, b, x, p, n in counts if (e, b) == (enc, band) and not p for _ in range(n)]
                fine = [x for x in sorted(set(tested) | set(null)) if any(t <= x for t in tested) and (1 + sum(v <= x for v in null)) / (1 + len(null)) * len(tested) <= 0.05 * sum(t <= x for t in tested)]
                assert got.get(f"{enc}|{band}") == (fine[-1] if fine else None)


def test_secrets_find_planted_tokens_and_leave_prose(spark):
    rng = np.random.default_rng(12)
    docs = table(spark, "/root/testdata/sf0.01", "documents").select("doc_id", "text")
    plain = secrets.scan(docs, Workspace(spark, "t")).select(F.explode("spans").alias("s")).filter("s.kind = 'random'")
    assert plain.count() == 0
    rows, planted = [], {}
    for i, r in enumerate(docs.filter("doc_id % 5 = 0").collect()):
        key = "".join(rng.choice(list(secrets.ALPHABETS["base64"][:62]), 32))
        rows.append((r.doc_id, f"use {key} now. {r.text or ''}"))
        planted[r.doc_id] = "random:4:36"
    mixed = docs.filter("doc_id % 5 <> 0").union(spark.createDataFrame(rows, "doc_id long, text string"))
    found = secrets.scan(mixed, Workspace(spark, "t")).select("doc_id", F.explode("spans").alias("s")).filter("s.kind = 'random'").select("doc_id", F.concat_ws(":", "s.kind", "s.start", "s.end").alias("s")).collect()
    right = sum(planted.get(r.doc_id) == r.s for r in found)
    assert right / len(planted) > 0.9 and right / len(found) > 0.95


# ---- op10


def plain_feistel(left, right, left_size, right_size, key, label):
    draw = lambda n, half: int(hashlib.sha256(f"{key}|{label}|{n}|{half}".encode()).hexdigest()[:15], 16)
    for n in range(pseudonyms.ROUNDS):
        if n % 2 == 0:
            left = (left + draw(n, right)) % left_size
        else:
            right = (right + draw(n, left)) % right_size
    return left, right


def plain_pseudonym(kind, digits, key):
    if kind == "ssn":
        area, group, serial = int(digits[:3]), int(digits[3:5]), int(digits[5:])
        a, s = plain_feistel((area - 1 - (area > 666)) * 99 + group - 1, serial - 1, 898 * 99, 9999, key, "ssn")
        area = a // 99 + 1
        return f"{area + (area >= 666):03d}{a % 99 + 1:02d}{s + 1:04d}"
    if kind == "phone":
        area, code, line = int(digits[:3]), int(digits[3:6]), int(digits[6:])
        la, lc = 200 * (area >= 200), 200 * (code >= 200)
        a, r = plain_feistel(area - la, (code - lc) * 10000 + line, 800 if la else 200, (800 if lc else 200) * 10000, key, "phone")
        return f"{a + la:03d}{r // 10000 + lc:03d}{r % 10000:04d}"
    body, n = digits[:-1], len(digits) - 1
    half = n // 2
    a, b = plain_feistel(int(body[:half]), int(body[half:]), 10**half, 10 ** (n - half), key, "card")
    new = f"{a:0{half}d}{b:0{n - half}d}"
    return next(new + str(c) for c in range(10) if luhn(new + str(c)))


def test_pseudonyms_equal_their_plain_twin_and_stay_valid(spark):
    rng = np.random.default_rng(5)
    cases = {}
    for i in range(600):
        area = int(rng.choice([a for a in range(1, 900) if a != 666]))
        cases[i] = ("ssn", f"{area:03d}-{rng.integers(1, 100):02d}-{rng.integers(1, 10000):04d}")
        cases[1000 + i] = ("phone", f"{rng.integers(0, 1000):03d}-{rng.integers(0, 1000):03d}-{rng.integers(0, 10000):04d}")
        body = "".join(map(str, rng.integers(0, 10, rng.integers(12, 19))))
        cases[2000 + i] = ("card", next(body + str(c) for c in range(10) if luhn(body + str(c))))
    docs = docs_of(spark, [(i, f"x {v} y") for i, (_, v) in cases.items()])
    out = pseudonyms.pseudonymized(docs, "the-key")
    got = {r.doc_id: (r.text[2:-2], [p.kind for p in r.pii]) for r in out.collect()}
    for i, (kind, value) in cases.items():
        new, kinds = got[i]
        assert kinds == [kind] and re.sub(r"\D", "", new) == plain_pseudonym(kind, re.sub(r"\D", "", value), "the-key")
        assert re.sub(r"\d", "0", new) == re.sub(r"\d", "0", value) and (kind != "ssn" or not re.search(pseudonyms.NO_SSN, new))
    assert "the-key" not in out._jdf.queryExecution().toString()


def test_pseudonyms_of_long_texts_and_clashing_columns(spark):
    text = "call 212-555-0123 or " * 20000
    docs = docs_of(spark, [(1, text), (2, None), (3, "")]).withColumn("PII", F.lit(1)).withColumn("__key", F.lit("k")).withColumn("__hits", F.lit(2))
    out = pseudonyms.pseudonymized(docs, "k")
    rows = {r.doc_id: r for r in out.collect()}
    assert out.columns == [c for c in docs.columns if c != "PII"] + ["pii"] and len(rows[1].pii) == 20000 and len(rows[1].text) == len(text)
    assert len(set(re.findall(r"\d{3}-\d{3}-\d{4}", rows[1].text))) == 1 and rows[2].text is None and rows[3].pii == [] and rows[1]["__key"] == "k"


def test_quality_tasks_hold_no_tokenizer_and_few_words(spark, monkeypatch):
    runs, docs = [], table(spark, SF, "documents")
    monkeypatch.setattr(type(docs), "mapInArrow", lambda self, run, schema: runs.append(run))
    quality.features(docs, quality.Settings())
    quality.score(docs, quality.Model(np.zeros(1), np.zeros(1)))
    for run in runs:
        tokens.tokenizer(vocabulary_path())  # as a worker that a packing stage has used before
        assert list(run(iter(()))) == [] and not tokens._tokenizers
    view = quality.TextView()
    for k in range(4):
        view(b" ".join(b"w%d" % i for i in range(k * 40_000, (k + 1) * 40_000)))
    assert len(runs) == 2 and len(view.known) <= 100_000
