"""The methods as queries over the given tables, each with its SQL where SQL can express it.

Stand-ins, named as such: publication days come from doc_id, monthly snapshots from doc_id % 1000,
databases from the number in ``source``, domains from ``lang``, titles from the first line, queries from
``benchmark`` and ``conversations``, and judged truth from the 80 % word definition.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from twinfold.functions import text as tx
from twinfold.functions.text import TokenRules
from twinfold.operators import baselines, cost, drift, evaluate, exact, groups, near, present, rankcorr, rarity, search, setjoin, taxonomy, vecjoin
from twinfold.runtime import Workspace, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def register(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return register


# ---- SQL building blocks -------------------------------------------------------------------------

TOKEN_SQL = tx.TOKEN.replace("'", "''")


def words(expr: str) -> str:
    return f"regexp_extract_all(lower(coalesce({expr}, '')), '{TOKEN_SQL}')"


KEEPS = {"alpha": r"(length(term) >= 3 AND regexp_full_match(term, '\p{L}+'))", "alnum_plus": "(length(term) >= 3)", "all": "true"}
TOK = f"toks AS (SELECT doc_id, lang, source, text, {words('text')} AS t FROM documents), tok AS MATERIALIZED (SELECT doc_id, lang, source, unnest(t) AS term, unnest(range(0, len(t))) AS pos FROM toks)"


def tab(kind: str = "alpha", name: str = "tab", where: str = "true", basis: str = "df") -> str:
    return f"""n_{name} AS (SELECT count(*) AS n FROM documents WHERE {where}),
l_{name} AS (SELECT term, count(DISTINCT doc_id) AS df, count(*) AS cf FROM tok WHERE {KEEPS[kind]} AND {where} GROUP BY term),
{name} AS (SELECT term, df, cf, ln((n + 0.5) / df) / ln(n + 1.0) AS idf, row_number() OVER (ORDER BY df, term) AS term_id FROM l_{name}, n_{name} WHERE {basis} >= 5)"""


def vec(n: int = 60) -> str:
    return f"""ids AS (SELECT DISTINCT doc_id, term_id FROM tok JOIN tab USING (term)),
v AS MATERIALIZED (SELECT * FROM (SELECT doc_id, term_id, row_number() OVER (PARTITION BY doc_id ORDER BY term_id) AS r FROM ids) WHERE r <= {n}),
sz AS (SELECT doc_id, count(*) AS m FROM v GROUP BY doc_id),
ln AS (SELECT doc_id, len(t) AS len, date_diff('day', DATE '1980-01-01', DATE '2002-08-01') + doc_id % 92 AS day FROM toks),
sh AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM v a JOIN v b ON a.term_id = b.term_id AND a.doc_id < b.doc_id GROUP BY ALL),
met AS MATERIALIZED (SELECT a, b, shared, p.m AS ma, q.m AS mb, x.len AS la, y.len AS lb, x.day AS da, y.day AS db FROM sh JOIN sz p ON p.doc_id = a JOIN sz q ON q.doc_id = b JOIN ln x ON x.doc_id = a JOIN ln y ON y.doc_id = b)"""


LENGTH_OK = "abs(la - lb) * 1000 <= 200 * greatest(la, lb)"
SHARE_OK = "shared * 1000 >= 800 * greatest(ma, mb)"


def near_sql(where: str, n: int = 60) -> str:
    return f"WITH {TOK}, {tab()}, {vec(n)} SELECT a, b, shared::INT AS shared FROM met WHERE {where}"


def tops(cap: str = "idf <= 0.8", k: int = 6, tab: str = "tab", end: str = "", tok: str = "tok") -> str:
    return f"""f{end} AS (SELECT doc_id, term_id, term, min(pos) AS pos FROM {tok} JOIN {tab} USING (term) WHERE {cap} GROUP BY ALL),
top{end} AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY term_id) AS r FROM f{end}) WHERE r <= {k})"""


def key_of(end: str, bin: int = 1, relative: bool = True, k: int = 6, name: str | None = None) -> str:
    """ky..(doc_id, key) from top.., for queries with several tables or texts."""
    base = "min(pos) OVER (PARTITION BY doc_id)" if relative else "0"
    return f"""ky{name or end} AS (SELECT doc_id, sha1(string_agg(term || ':' || off, '|' ORDER BY r)) AS key FROM (SELECT doc_id, term, r, (ceil((pos - {base}) / {bin}.0) * {bin})::INT AS off FROM top{end}) GROUP BY doc_id HAVING count(*) >= {k})"""


def keys(bin: int = 1, relative: bool = True, k: int = 6) -> str:
    base = "min(pos) OVER (PARTITION BY doc_id)" if relative else "0"
    return f"""it AS (SELECT doc_id, term, r, (ceil((pos - {base}) / {bin}.0) * {bin})::INT AS off FROM top),
ky AS (SELECT doc_id, sha1(string_agg(term || ':' || off, '|' ORDER BY r)) AS key FROM it GROUP BY doc_id HAVING count(*) >= {k}),
sig AS (SELECT doc_id, len(t)::INT AS len, key FROM toks LEFT JOIN ky USING (doc_id))"""


def key_sql(select: str, **options) -> str:
    cap = options.pop("cap", "idf <= 0.8")
    return f"WITH {TOK}, {tab()}, {tops(cap, options.get('k', 6))}, {keys(**options)} {select}"


RANK = """SELECT '{a}-{b}' AS period, '{kind}' AS kind, count(*) AS n, round(corr(rx, ry), 6) AS r FROM (
  SELECT rank() OVER (ORDER BY x) + (count(*) OVER (PARTITION BY x) - 1) / 2.0 AS rx, rank() OVER (ORDER BY y) + (count(*) OVER (PARTITION BY y) - 1) / 2.0 AS ry
  FROM (SELECT term, {a} AS x, {b} AS y FROM snap_{kind} WHERE {a} >= 5 AND {b} >= 5))"""
SNAP = """snap_{kind} AS (SELECT term, count(DISTINCT doc_id) FILTER (WHERE doc_id % 1000 < 848) AS aug, count(DISTINCT doc_id) FILTER (WHERE doc_id % 1000 < 933) AS sep, count(DISTINCT doc_id) AS oct FROM tok WHERE {keep} GROUP BY term)"""


def snap(kind: str) -> str:
    return SNAP.format(kind=kind, keep=KEEPS[kind])


def rank_sql(kinds: tuple[str, ...]) -> str:
    return f"WITH {TOK}, " + ", ".join(snap(k) for k in kinds) + " " + " UNION ALL ".join(RANK.format(a=a, b=b, kind=k) for k in kinds for a, b in drift.PERIODS)


TURNS = "turns AS (SELECT 1000 + row_number() OVER (ORDER BY conv_id, turn) - 1 AS query_id, text FROM (SELECT * FROM conversations WHERE role = 'user' ORDER BY conv_id, turn LIMIT 60))"
ASKED = f"{TURNS}, asked AS (SELECT item_id AS query_id, text FROM benchmark WHERE item_id < 40 UNION ALL SELECT query_id, text FROM turns)"


def lists_sql(top: int = 20) -> str:
    return f"""{ASKED}, qt AS (SELECT DISTINCT query_id, term FROM (SELECT query_id, unnest({words('text')}) AS term FROM asked)),
sc AS (SELECT q.query_id, d.doc_id, sum(round(idf * 1000000)::BIGINT)::BIGINT AS score FROM qt q JOIN tab USING (term) JOIN (SELECT DISTINCT doc_id, term FROM tok) d USING (term) GROUP BY ALL),
full_list AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, doc_id) AS rank, count(*) OVER (PARTITION BY query_id) AS hits FROM sc),
res AS MATERIALIZED (SELECT query_id, rank::INT AS rank, doc_id, score FROM full_list WHERE rank <= {top} AND hits >= {top})"""


FOUND = f"found AS MATERIALIZED (SELECT x.query_id, met.a, met.b, shared FROM res x JOIN met ON x.doc_id = met.a JOIN res y ON y.doc_id = met.b AND y.query_id = x.query_id WHERE {LENGTH_OK} AND {SHARE_OK} AND abs(da - db) <= 42 AND ma >= 20 AND mb >= 20)"
WORDS = "dw AS MATERIALIZED (SELECT doc_id, hash(w) AS w, m FROM (SELECT doc_id, unnest(list_distinct(t)) AS w, len(list_distinct(t)) AS m FROM toks WHERE len(list_distinct(t)) >= 20)), wc AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b, a.m AS ma, b.m AS mb, count(*) AS shared FROM dw a JOIN dw b ON a.w = b.w AND a.doc_id < b.doc_id GROUP BY ALL)"
PAD = f"""unl AS (SELECT DISTINCT doc_id, term FROM tok WHERE {KEEPS['alpha']} AND term NOT IN (SELECT term FROM tab)),
fl AS (SELECT doc_id, (-1 - ('0x' || substr(md5(term), 1, 7))::BIGINT)::INT AS term_id, row_number() OVER (PARTITION BY doc_id ORDER BY term) + 60 AS r FROM unl),
mixed AS (SELECT doc_id, term_id, min(r) AS r FROM (SELECT * FROM v UNION ALL SELECT doc_id, term_id, r FROM fl WHERE r <= 120) GROUP BY ALL),
padded AS MATERIALIZED (SELECT doc_id, term_id, i AS r FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY r) AS i FROM mixed) WHERE i <= 60),
pz AS MATERIALIZED (SELECT doc_id, count(*) AS m FROM padded GROUP BY doc_id)"""
#: Pairs inside result lists, and the judged truth among them.
LISTED = """lp AS MATERIALIZED (SELECT DISTINCT x.doc_id AS a, y.doc_id AS b FROM res x JOIN res y ON x.query_id = y.query_id AND x.doc_id < y.doc_id),
lw AS MATERIALIZED (SELECT doc_id, list_distinct(t) AS s FROM toks WHERE doc_id IN (SELECT doc_id FROM res) AND len(list_distinct(t)) >= 20),
tc AS MATERIALIZED (SELECT lp.a, lp.b, len(list_intersect(p.s, q.s)) AS shared, len(p.s) AS ma, len(q.s) AS mb FROM lp JOIN lw p ON p.doc_id = lp.a JOIN lw q ON q.doc_id = lp.b),
truth AS MATERIALIZED (SELECT x.query_id, a, b FROM tc JOIN res x ON x.doc_id = a JOIN res y ON y.doc_id = b AND y.query_id = x.query_id WHERE shared * 1000 >= 800 * greatest(ma, mb)),
ps AS MATERIALIZED (SELECT a, b, count(*) AS shared FROM lp JOIN padded p ON p.doc_id = a JOIN padded q ON q.doc_id = b AND q.term_id = p.term_id GROUP BY a, b)"""
HALF = "CASE WHEN query_id % 2 = 1 THEN 'train' ELSE 'test' END"


def found_sql(name: str, days: int, permille: int = 800) -> str:
    return f"{name} AS MATERIALIZED (SELECT rx.query_id, a, b FROM ps JOIN pz p ON p.doc_id = a JOIN pz q ON q.doc_id = b JOIN ln x ON x.doc_id = a JOIN ln y ON y.doc_id = b JOIN res rx ON rx.doc_id = a JOIN res ry ON ry.doc_id = b AND ry.query_id = rx.query_id WHERE p.m >= 20 AND q.m >= 20 AND abs(x.day - y.day) <= {days} AND abs(x.len - y.len) * 1000 <= 200 * greatest(x.len, y.len) AND shared * 1000 >= {permille} * greatest(p.m, q.m))"


def walk_sql(pairs: str, lists: str = "res") -> str:
    """set_..(query_id, rank, doc_id, lead): the leader walk of each list, one rank a step; mem_..: sets of two and more."""
    return f"""nb_{pairs} AS MATERIALIZED (SELECT query_id, doc_id, list(o) AS near FROM (SELECT query_id, a AS doc_id, b AS o FROM {pairs} UNION ALL SELECT query_id, b, a FROM {pairs}) GROUP BY ALL),
row_{pairs} AS MATERIALIZED (SELECT r.query_id, r.rank, r.doc_id, coalesce(near, []) AS near FROM {lists} r LEFT JOIN nb_{pairs} n ON n.query_id = r.query_id AND n.doc_id = r.doc_id),
walk_{pairs} AS (SELECT DISTINCT query_id, 0 AS rank, []::BIGINT[] AS leaders, NULL::BIGINT AS doc_id, NULL::BIGINT AS lead FROM {lists}
  UNION ALL SELECT w.query_id, r.rank, CASE WHEN len(list_filter(w.leaders, lambda x: list_contains(r.near, x))) = 0 THEN list_append(w.leaders, r.doc_id) ELSE w.leaders END, r.doc_id, coalesce(list_filter(w.leaders, lambda x: list_contains(r.near, x))[1], r.doc_id)
  FROM walk_{pairs} w JOIN row_{pairs} r ON r.query_id = w.query_id AND r.rank = w.rank + 1),
set_{pairs} AS MATERIALIZED (SELECT query_id, rank::INT AS rank, doc_id, lead FROM walk_{pairs} WHERE rank > 0),
mem_{pairs} AS MATERIALIZED (SELECT query_id, lead, list_sort(list(DISTINCT doc_id)) AS members FROM set_{pairs} GROUP BY ALL HAVING count(DISTINCT doc_id) > 1)"""


def study_sql(select: str, *found: str, truth: bool = False) -> str:
    """A query over result lists, padded vectors, truth, and leader sets of the given found pairs."""
    parts = [TOK, tab(), vec(), lists_sql(), PAD, LISTED, *found, *[walk_sql(f.split(" ")[0]) for f in found], *([walk_sql("truth")] if truth else [])]
    return "WITH RECURSIVE " + ",\n".join(parts) + f"\n{select}"


AGREE_ON = {"exact": "f.members = t.members", "overlap": "len(list_intersect(f.members, t.members)) > 1"}


def agree_sql(found: str, match: str) -> str:
    """SELECT half, agree, misses, over of found sets against the truth."""
    if match == "pairs":
        link = lambda m: f"(SELECT DISTINCT query_id, x.i AS a, y.i AS b FROM (SELECT query_id, members, unnest(members) AS i FROM {m}) x, LATERAL (SELECT unnest(x.members) AS i) y WHERE x.i < y.i)"
        f, t, hold = link(f"mem_{found}"), link("mem_truth"), "f.a = t.a AND f.b = t.b"
    else:
        f, t, hold = f"mem_{found}", "mem_truth", AGREE_ON[match]
    return f"""SELECT {HALF} AS half, count(*) FILTER (WHERE kind = 'agree') AS agree, count(*) FILTER (WHERE kind = 'misses') AS misses, count(*) FILTER (WHERE kind = 'over') AS over FROM (
  SELECT query_id, CASE WHEN EXISTS (SELECT 1 FROM {f} f WHERE f.query_id = t.query_id AND {hold}) THEN 'agree' ELSE 'misses' END AS kind FROM {t} t
  UNION ALL SELECT query_id, 'over' FROM {f} f WHERE NOT EXISTS (SELECT 1 FROM {t} t WHERE f.query_id = t.query_id AND {hold})) GROUP BY 1"""


# ---- inputs --------------------------------------------------------------------------------------


def docs_of(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents")


def rarity_of(docs: DataFrame, ws: Workspace, **options) -> tuple[DataFrame, int]:
    """The rarity table, written once, and its size, which decides on broadcasting."""
    t = ws.keep(rarity.rarity_table(docs, **options), "rarity")
    return t, t.count()


def signed(spark: SparkSession, sf: str, n: int = 60, **options) -> tuple[DataFrame, DataFrame, DataFrame, Workspace]:
    ws = Workspace(spark, "near")
    docs = docs_of(spark, sf)
    t, size = rarity_of(docs, ws)
    return ws.keep(near.signature(docs, t, n, table_rows=size, **options), "signatures"), docs, t, ws


def topped(spark: SparkSession, sf: str, k: int = 6, max_idf: float | None = 0.8) -> DataFrame:
    ws = Workspace(spark, "exact")
    docs = docs_of(spark, sf)
    t, size = rarity_of(docs, ws)
    return exact.top_terms(docs, t, k, max_idf, table_rows=size)


def asked(spark: SparkSession, sf: str, items: int = 40, turns: int = 60) -> DataFrame:
    bench = table(spark, sf, "benchmark").filter(F.col("item_id") < items).select(F.col("item_id").alias("query_id"), "text")
    first = table(spark, sf, "conversations").filter("role = 'user'").orderBy("conv_id", "turn").limit(turns)
    return bench.unionByName(first.withColumn("query_id", (F.row_number().over(Window.orderBy("conv_id", "turn")) + 999).cast("long")).select("query_id", "text"))  # at most ``turns`` rows


def lists(spark: SparkSession, sf: str, docs: DataFrame, t: DataFrame, ws: Workspace, top: int = 20, queries: DataFrame | None = None) -> DataFrame:
    r = search.ranked_lists(queries if queries is not None else asked(spark, sf), docs, t, top)
    full = r.groupBy("query_id").agg(F.max("rank").alias("hits")).filter(F.col("hits") >= top)
    return ws.keep(r.join(full, "query_id", "left_semi"), f"lists_{top}")


def study(spark: SparkSession, sf: str, top: int = 20, date_window: int = 42, padded: bool = True, ratio_permille: int = 800) -> dict:
    """Signatures, result lists and found pairs. Short vectors are padded with the documents' own unlisted terms, which served best."""
    sig, docs, t, ws = signed(spark, sf)
    if padded:
        sig = ws.keep(near.pad(sig, docs, t), "padded")
    res = lists(spark, sf, docs, t, ws, top)
    found = ws.keep(near.pairs_in_results(res, sig, date_window=date_window, ratio_permille=ratio_permille), "found")
    return {"sig": sig, "docs": docs, "table": t, "ws": ws, "results": res, "found": found}


def found_again(s: dict, date_window: int) -> DataFrame:
    """The found pairs of the same study under another date window."""
    return s["ws"].keep(near.pairs_in_results(s["results"], s["sig"], date_window=date_window), f"found_{date_window}")


def truth_pairs(s: dict) -> DataFrame:
    return s["ws"].keep(baselines.truth_in_results(s["results"], s["docs"]), "truth")


def sets_of(s: dict, pairs: DataFrame | None = None) -> DataFrame:
    """Leader sets of the result lists, written."""
    return s["ws"].keep(groups.leader_sets(s["results"], s["found"] if pairs is None else pairs), "sets")


# ---- T: text and term statistics -----------------------------------------------------------------


@query(f"WITH {TOK} SELECT term, count(*) AS n FROM tok GROUP BY term")
def t1_tokens(spark, sf):
    return tx.explode_tokens(docs_of(spark, sf)).groupBy("term").agg(F.count("*").alias("n"))


def _terms(kind):
    return lambda spark, sf: tx.explode_tokens(docs_of(spark, sf), TokenRules(kind)).groupBy("term").agg(F.count("*").alias("n"))


for _kind in ("alpha", "alnum_plus"):
    query(f"WITH {TOK} SELECT term, count(*) AS n FROM tok WHERE {KEEPS[_kind]} GROUP BY term", f"t2_terms_{_kind}")(_terms(_kind))


@query(f"WITH {TOK} SELECT doc_id, len(t)::BIGINT AS len, len({words('CASE WHEN contains(text, chr(10)) THEN substr(text, instr(text, chr(10)) + 1) ELSE text END')})::BIGINT AS len_without_title FROM toks")
def t3_body_length(spark, sf):
    body = tx.split_title(F.col("text"))[1]
    return docs_of(spark, sf).select("doc_id", tx.body_length("text").alias("len"), tx.body_length(body).alias("len_without_title"))


BODY_SQL = r"regexp_replace(regexp_replace(regexp_extract(coalesce(html, ''), '<article[^>]*>(.*?)</article>', 1, 'is'), '<h1[^>]*>.*?</h1>', ' ', 'gis'), '<[^>]*>', ' ', 'gs')"


@query(f"SELECT page_id, regexp_extract(coalesce(html, ''), '<title>(.*?)</title>', 1, 'is') AS title, len({words(BODY_SQL)})::BIGINT AS body_tokens FROM pages")
def t4_page_split(spark, sf):
    return tx.split_page(table(spark, sf, "pages")).select("page_id", "title", tx.body_length("body").alias("body_tokens"))


@query(f"WITH {TOK} SELECT source, term, count(DISTINCT doc_id)::BIGINT AS df, count(*)::BIGINT AS cf FROM tok WHERE {KEEPS['alpha']} GROUP BY ALL")
def t5_listing(spark, sf):
    return rarity.term_listing(docs_of(spark, sf), by=("source",))


def four_databases(spark, sf) -> list[DataFrame]:
    return [
        docs_of(spark, sf).select("text"), tx.split_page(table(spark, sf, "pages")).select(F.col("body").alias("text")),
        table(spark, sf, "conversations").select("text"), table(spark, sf, "benchmark").select("text")]


FOUR = f"all_texts AS (SELECT 'd' || doc_id AS k, text FROM documents UNION ALL SELECT 'p' || page_id, {BODY_SQL} FROM pages UNION ALL SELECT 'c' || conv_id || '/' || turn, text FROM conversations UNION ALL SELECT 'b' || item_id, text FROM benchmark), four AS (SELECT k, unnest({words('text')}) AS term FROM all_texts)"


@query(f"WITH {FOUR} SELECT term, count(DISTINCT k)::BIGINT AS df, count(*)::BIGINT AS cf FROM four WHERE {KEEPS['alpha']} GROUP BY term")
def t6_meta_merge(spark, sf):
    return rarity.merge_listings(*[rarity.term_listing(d) for d in four_databases(spark, sf)])


@query(f"WITH {TOK} SELECT term, count(DISTINCT doc_id)::BIGINT AS df, count(*)::BIGINT AS cf FROM tok WHERE {KEEPS['alpha']} AND (doc_id % 3 < 2 OR doc_id % 2 = 0) GROUP BY term")
def t6_overlapping_merge(spark, sf):
    """Two databases that share documents: a shared document counts once."""
    docs = docs_of(spark, sf)
    both = [rarity.document_terms(d, "doc_id") for d in (docs.filter("doc_id % 3 < 2"), docs.filter("doc_id % 2 = 0"))]
    return rarity.merge_listings(*both, disjoint=False, key="doc_id")


@query(f"WITH {TOK}, {tab()} SELECT term, df::BIGINT AS df, round(idf, 6) AS idf, round(ln((n + 0.5) / df), 6) AS raw FROM tab, n_tab")
def t7_normalized_idf(spark, sf):
    docs = docs_of(spark, sf)
    n = docs.count()
    t = rarity.build_table(rarity.term_listing(docs), n)
    return t.select("term", "df", F.round("idf", 6).alias("idf"), F.round(rarity.raw_idf(F.col("df"), n), 6).alias("raw"))


@query(f"WITH {TOK}, {tab()} SELECT term, df::BIGINT AS df, cf::BIGINT AS cf, round(idf, 6) AS idf FROM tab WHERE idf <= 0.7")
def t8_rarity_table(spark, sf):
    return rarity.rarity_table(docs_of(spark, sf), max_idf=0.7).select("term", "df", "cf", F.round("idf", 6).alias("idf"))


@query(f"WITH {TOK}, {tab(basis='cf')} SELECT term, df::BIGINT AS df, cf::BIGINT AS cf, round(idf, 6) AS idf FROM tab")
def t8_rarity_table_by_occurrences(spark, sf):
    return rarity.rarity_table(docs_of(spark, sf), basis="cf").select("term", "df", "cf", F.round("idf", 6).alias("idf"))


@query(f"WITH {TOK}, {tab()} SELECT term, term_id::INT AS term_id FROM tab")
def t9_term_ids(spark, sf):
    return rarity.rarity_table(docs_of(spark, sf)).select("term", "term_id")


@query(f"WITH {TOK}, {tab()}, {tab(name='dom', where=chr(108) + 'ang = ' + chr(39) + 'en' + chr(39))}, p AS (SELECT term, percent_rank() OVER (ORDER BY df) AS rank_a FROM tab), q AS (SELECT term, percent_rank() OVER (ORDER BY df) AS rank_b FROM dom) SELECT term, round(rank_a, 6) AS rank_a, round(rank_b, 6) AS rank_b, round(rank_b - rank_a, 6) AS shift FROM p JOIN q USING (term)")
def t11_rank_shift(spark, sf):
    docs = docs_of(spark, sf)
    en = docs.filter("lang = 'en'")
    return rarity.compare_ranks(rarity.rarity_table(docs), rarity.rarity_table(en)).select("term", *[F.round(c, 6).alias(c) for c in ("rank_a", "rank_b", "shift")])


POLICIES = {"frozen": ("aug", "aug", "aug"), "every_k": ("aug", "aug", "oct"), "always": ("aug", "sep", "oct"), "two_pass": ("aug", "sep", "oct")}
LIMITS = {"aug": 848, "sep": 933, "oct": 1000}


@query("WITH " + TOK + ", " + ", ".join(tab(name=f"t_{s}", where=f"doc_id % 1000 < {LIMITS[s]}") for s in LIMITS) + " " + " UNION ALL ".join(f"SELECT '{p}' AS policy, '{s}' AS snapshot, count(*)::BIGINT AS terms, sum(df)::BIGINT AS total_df FROM t_{used}" for p, three in POLICIES.items() for s, used in zip(LIMITS, three)))
def t12_policies(spark, sf):
    docs = docs_of(spark, sf)
    ws = Workspace(spark, "policy")
    snaps = [(s, docs.filter(drift.member(s))) for s in drift.SNAPSHOTS]
    out = []
    for p in POLICIES:
        for s, t in rarity.policy(p, snaps).items():
            out.append(t.agg(F.count("*").alias("terms"), F.sum("df").alias("total_df")).select(F.lit(p).alias("policy"), F.lit(s).alias("snapshot"), "terms", "total_df"))
    return ws.keep(reduce(lambda a, b: a.unionByName(b), out), "policies")


@query("WITH " + TOK + ", " + ", ".join(tab(name=f"t_{s}", where=f"doc_id % 1000 < {LIMITS[s]} AND lang = 'en'") for s in LIMITS) + " " + " UNION ALL ".join(f"SELECT '{s}' AS snapshot, count(*)::BIGINT AS terms, sum(df)::BIGINT AS total_df FROM t_{s}" for s in LIMITS))
def t12_domain_scope(spark, sf):
    """Tables of one domain, rebuilt at every snapshot."""
    docs = docs_of(spark, sf)
    snaps = [(s, docs.filter(drift.member(s))) for s in drift.SNAPSHOTS]
    out = [t.agg(F.count("*").alias("terms"), F.sum("df").alias("total_df")).select(F.lit(s).alias("snapshot"), "terms", "total_df") for s, t in rarity.policy("always", snaps, domain=F.col("lang") == "en").items()]
    return reduce(lambda a, b: a.unionByName(b), out)


# ---- C: correlation and drift --------------------------------------------------------------------


@query(rank_sql(("alpha",)))
def c1_spearman(spark, sf):
    return drift.rank_table(docs_of(spark, sf), ("alpha",)).withColumn("r", F.round("r", 6))


PLAIN = """SELECT '{a}-{b}' AS period, 'alpha' AS kind, count(*) AS n, round(1 - 6 * sum((rx - ry) * (rx - ry))::DOUBLE / (count(*)::DOUBLE * (count(*)::DOUBLE * count(*) - 1)), 6) AS r FROM (
  SELECT row_number() OVER (ORDER BY x, term) AS rx, row_number() OVER (ORDER BY y, term) AS ry FROM (SELECT term, {a} AS x, {b} AS y FROM snap_alpha WHERE {a} >= 5 AND {b} >= 5))"""


@query(f"WITH {TOK}, {snap('alpha')} " + " UNION ALL ".join(PLAIN.format(a=a, b=b) for a, b in drift.PERIODS))
def c2_plain(spark, sf):
    return drift.rank_table(docs_of(spark, sf), ("alpha",), rankcorr.spearman_plain).withColumn("r", F.round("r", 6))


@query(rank_sql(("alpha",)))
def c3_pearson_midrank(spark, sf):
    return drift.rank_table(docs_of(spark, sf), ("alpha",), rankcorr.pearson_midrank).withColumn("r", F.round("r", 6))


SPECIAL = f"""WITH {TOK}, l AS (SELECT term, count(DISTINCT doc_id) AS x FROM tok WHERE {KEEPS['alpha']} GROUP BY term)
SELECT 'all_tied' AS case_name, count(*) AS n, NULL::DOUBLE AS r FROM l UNION ALL SELECT 'one_term', least(count(*), 1), NULL FROM l
UNION ALL SELECT 'reverse', count(*), CASE WHEN count(DISTINCT x) > 1 THEN (-1.0)::DOUBLE END FROM l UNION ALL SELECT 'same', count(*), CASE WHEN count(DISTINCT x) > 1 THEN 1.0::DOUBLE END FROM l"""


@query(SPECIAL)
def c4_special_values(spark, sf):
    """Coefficients whose value is known, on the counts of the documents' terms."""
    ws = Workspace(spark, "special")
    t = ws.keep(rarity.term_listing(docs_of(spark, sf)).select("term", "df"), "listing")
    df, one = F.col("df"), F.lit(1).cast("long")
    cases = {"same": (t, df, df), "reverse": (t, df, -df), "all_tied": (t, one, df), "one_term": (t.orderBy("term").limit(1), df, df)}
    rows = [rankcorr.spearman_ties(d.select("term", x.alias("x"), y.alias("y"))).select(F.lit(name).alias("case_name"), "n", F.round("r", 6).alias("r")) for name, (d, x, y) in cases.items()]
    return reduce(lambda a, b: a.unionByName(b), rows)


GROWTH = "SELECT {key} AS db, count(*) FILTER (WHERE doc_id % 1000 < 848) AS aug, count(*) FILTER (WHERE doc_id % 1000 < 933) AS sep, count(*) AS oct FROM documents GROUP BY ALL"


@query("WITH g AS (" + GROWTH.format(key="'db' || (regexp_extract(source, '[0-9]+')::INT % 8)") + " UNION ALL " + GROWTH.format(key="'total'") + ") SELECT db, aug, sep, oct, round(100.0 * (sep - aug) / nullif(aug, 0), 6) AS pct1, round(100.0 * (oct - sep) / nullif(sep, 0), 6) AS pct2 FROM g")
def c5_growth(spark, sf):
    db = F.concat(F.lit("db"), (F.regexp_extract("source", "[0-9]+", 0).cast("int") % 8).cast("string"))
    return drift.growth(docs_of(spark, sf), db).select("db", "aug", "sep", "oct", F.round("pct1", 6).alias("pct1"), F.round("pct2", 6).alias("pct2"))


@query(rank_sql(("alpha", "alnum_plus")))
def c6_rank_table(spark, sf):
    return drift.rank_table(docs_of(spark, sf)).withColumn("r", F.round("r", 6))


def survival_sql(equality: str, terms: str, kind: str = "alpha") -> str:
    def lst(name, also):
        cond = f"{name} >= 5 AND ln((n_{name} + 0.5) / {name}) / ln(n_{name} + 1.0) <= 0.8" + (f" AND {also} >= 5" if also else "")
        return f"coalesce(list({{'df': {name}, 'term': term}} ORDER BY {name}, term) FILTER (WHERE {cond}), [])"

    parts = " UNION ALL ".join(f"SELECT doc_id, '{a}-{b}' AS period, {lst(a, None)} AS x, {lst(b, a if terms == 'common' else None)} AS y FROM w, nn GROUP BY doc_id" for a, b in drift.PERIODS)
    cut = lambda c: f"list_transform({c}[1:k], lambda e: e.term)"
    same = {"sequence": f"{cut('x')} = {cut('y')}", "set": f"list_sort({cut('x')}) = list_sort({cut('y')})"}[equality]
    return f"""WITH {TOK}, {snap(kind)}, nn AS (SELECT count(*) FILTER (WHERE doc_id % 1000 < 848) AS n_aug, count(*) FILTER (WHERE doc_id % 1000 < 933) AS n_sep, count(*) AS n_oct FROM documents),
picked AS (SELECT doc_id, lang FROM (SELECT doc_id, lang, row_number() OVER (PARTITION BY lang ORDER BY doc_id) AS i FROM documents WHERE doc_id % 1000 < 848 AND lang IN ('en', 'fr', 'de')) WHERE i <= 1000),
w AS (SELECT DISTINCT p.doc_id, s.* FROM picked p JOIN tok USING (doc_id) JOIN snap_{kind} s USING (term)),
c AS ({parts}),
filled AS (SELECT p.lang, per.period, coalesce(c.x, []) AS x, coalesce(c.y, []) AS y FROM picked p CROSS JOIN (SELECT unnest(['aug-sep', 'sep-oct', 'aug-oct']) AS period) per LEFT JOIN c ON c.doc_id = p.doc_id AND c.period = per.period),
e AS (SELECT lang, period, k, {same} AS same FROM filled, (SELECT unnest(range(1, 31)) AS k)),
o AS (SELECT lang AS domain, period, k, count(*) FILTER (WHERE same) AS unchanged, count(*) AS total FROM e GROUP BY ALL)
SELECT domain, period, k::INT AS k, unchanged::BIGINT AS unchanged, total::BIGINT AS total FROM o UNION ALL SELECT 'all', period, k::INT, sum(unchanged)::BIGINT, sum(total)::BIGINT FROM o GROUP BY period, k"""


def survival_of(spark, sf, rules: TokenRules = TokenRules(), **options):
    docs = docs_of(spark, sf)
    ws = Workspace(spark, "drift")
    counts = ws.keep(drift.snapshot_counts(docs, rules), "counts")
    sample = drift.sample_per_group(docs.filter(drift.member("aug")).filter(F.col("lang").isin("en", "fr", "de")).select("doc_id", "lang", "text"), "lang", 1000)
    return drift.survival(docs, counts, drift.snapshot_sizes(docs), sample, rules=rules, **options)


@query(survival_sql("sequence", "all"))
def c7_survival_seq(spark, sf):
    return survival_of(spark, sf)


@query(survival_sql("set", "all"))
def c7_survival_set(spark, sf):
    return survival_of(spark, sf, equality="set")


@query(survival_sql("sequence", "all"))
def c7_survival_hash(spark, sf):
    return survival_of(spark, sf, equality="hash")


@query("SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY doc_id) AS i FROM documents) WHERE i <= 100")
def c8_sample(spark, sf):
    return drift.sample_per_group(docs_of(spark, sf).select("doc_id", "lang"), "lang", 100)


@query(survival_sql("sequence", "all", "alnum_plus"))
def c9_survival_alnum(spark, sf):
    return survival_of(spark, sf, TokenRules("alnum_plus"))


@query(survival_sql("sequence", "common"))
def c10_survival_common(spark, sf):
    return survival_of(spark, sf, terms="common")


# ---- I: identical duplicates ---------------------------------------------------------------------


@query(f"WITH {TOK}, {tab()}, {tops()} SELECT doc_id, r::INT AS r, term, pos::INT AS pos FROM top")
def i1_top_terms(spark, sf):
    return topped(spark, sf).select("doc_id", F.posexplode("top").alias("p", "t")).select("doc_id", (F.col("p") + 1).cast("int").alias("r"), "t.term", "t.pos")


@query(f"WITH {TOK}, {tab()}, {tops()}, {keys()} SELECT doc_id, r::INT AS r, term, off FROM it")
def i2_items(spark, sf):
    return topped(spark, sf).select("doc_id", F.posexplode(exact.items(F.col("top"))).alias("p", "i")).select("doc_id", (F.col("p") + 1).cast("int").alias("r"), "i.term", "i.off")


def _key(select="SELECT doc_id, len::BIGINT AS len, key FROM sig", k=6, max_idf=0.8, **options):
    return lambda spark, sf: exact.keyed(topped(spark, sf, k, max_idf), k, **options)


KEY = "SELECT doc_id, len::BIGINT AS len, key FROM sig"
query(key_sql(KEY), "i3_signature")(_key())
query(key_sql(KEY, relative=False), "i3_signature_absolute")(_key(offset_mode="absolute"))
query(key_sql(KEY, cap="idf <= 0.7"), "i3_signature_cap07")(_key(max_idf=0.7))
query(key_sql(KEY, bin=10), "i4_bin10")(_key(bin=10))
query(key_sql(KEY, bin=25), "i4_bin25")(_key(bin=25))
query(key_sql(KEY, bin=10, relative=False), "i4_bin10_absolute")(_key(bin=10, offset_mode="absolute"))
query(key_sql(KEY, k=5), "b10_five_terms")(_key(k=5))


@query(key_sql("SELECT key, len::BIGINT AS len, count(*) AS n FROM sig WHERE key IS NOT NULL GROUP BY ALL HAVING count(*) > 1", relative=False))
def i5_exact_groups(spark, sf):
    return exact.groups(exact.keyed(topped(spark, sf), offset_mode="absolute"))


@query(key_sql("SELECT x.doc_id AS a, y.doc_id AS b, x.key FROM sig x JOIN sig y ON x.key = y.key AND x.doc_id < y.doc_id WHERE abs(x.len - y.len) * 1000 <= 20 * greatest(x.len, y.len)", bin=10))
def i6_length_gate(spark, sf):
    return exact.gated_pairs(exact.keyed(topped(spark, sf), bin=10))


@query("WITH " + TOK + ", " + tab() + ", " + tops(k=30) + ", o AS (SELECT doc_id, term, r, pos - min(pos) OVER (PARTITION BY doc_id ORDER BY r) AS unused, pos FROM top), ks AS (SELECT unnest([1, 2, 4, 6, 10, 20, 30]) AS k), z AS (SELECT k, doc_id, string_agg(term || ':' || (pos - lo), '|' ORDER BY r) AS s FROM (SELECT k, doc_id, term, r, pos, min(pos) OVER (PARTITION BY k, doc_id) AS lo FROM o, ks WHERE r <= k) GROUP BY k, doc_id HAVING count(*) = k), d AS (SELECT k, s, len, count(*) AS n FROM z JOIN (SELECT doc_id, len(t) AS len FROM toks) USING (doc_id) GROUP BY ALL HAVING count(*) > 1) SELECT k::INT AS k, count(*) AS groups, sum(n)::BIGINT AS docs FROM d GROUP BY k")
def i7_k_sweep(spark, sf):
    tops_ = Workspace(spark, "sweep").keep(topped(spark, sf, 30), "tops")
    rows = [exact.groups(exact.keyed(tops_, k)).agg(F.count("*").alias("groups"), F.sum("n").alias("docs")).select(F.lit(k).cast("int").alias("k"), "groups", "docs").filter("groups > 0") for k in (1, 2, 4, 6, 10, 20, 30)]
    return reduce(lambda a, b: a.unionByName(b), rows)


@query(f"WITH {TOK}, {tab()}, {tops()}, it AS (SELECT doc_id, term, r, pos - min(pos) OVER (PARTITION BY doc_id) AS off FROM top), ky AS (SELECT doc_id, count(*) AS n, sha1(string_agg(term || ':' || off, '|' ORDER BY r)) AS key FROM it GROUP BY doc_id) SELECT doc_id, CASE WHEN n >= 1 THEN key END AS allowed, CASE WHEN n >= 6 THEN key ELSE sha1(array_to_string(t, ' ')) END AS fallback FROM toks LEFT JOIN ky USING (doc_id)")
def i8_short_documents(spark, sf):
    ws = Workspace(spark, "short")
    docs = docs_of(spark, sf)
    t, size = rarity_of(docs, ws)
    allowed = exact.signature(docs, t, short="allow", table_rows=size).select("doc_id", F.col("key").alias("allowed"))
    return allowed.join(exact.signature(docs, t, short="fallback", table_rows=size).select("doc_id", F.col("key").alias("fallback")), "doc_id")


@query(key_sql("SELECT key, s.len::BIGINT AS len, count(*) AS n, count(DISTINCT array_to_string(t, ' ')) AS n_distinct_bodies FROM sig s JOIN toks USING (doc_id) WHERE key IS NOT NULL GROUP BY ALL HAVING count(*) > 1"))
def i9_verify(spark, sf):
    return exact.verify(exact.keyed(topped(spark, sf)), docs_of(spark, sf))


EDIT_SQL = {
    "ticker": r"regexp_replace(text, '^((?:\S+\s+){9}\S+)', '\1 (XYZ)')",
    "substitution": r"regexp_replace(text, '^((?:\S+\s+){4})\S+', '\1changed')",
    "appended": "text || chr(10) || 'Additional paragraph follows here today.'",
}
BAND_SQL = "CASE WHEN len < 200 THEN 'below 200' ELSE '200 and more' END AS band"


def robustness_sql() -> str:
    parts = [TOK, tab(), "ln0 AS (SELECT doc_id, len(t) AS len FROM toks)", tops(end="_b")] + [key_of("_b", b, False, name=f"_b{b}") for b in (1, 10, 25)]
    out = []
    for e, expr in EDIT_SQL.items():
        parts += [f"tok_{e} AS MATERIALIZED (SELECT doc_id, unnest(t) AS term, unnest(range(0, len(t))) AS pos FROM (SELECT doc_id, {words(expr)} AS t FROM documents))", tops(end=f"_{e}", tok=f"tok_{e}")]
        for b in (1, 10, 25):
            parts.append(key_of(f"_{e}", b, False, name=f"_{e}{b}"))
            out.append(f"SELECT '{e}' AS edit, {b} AS bin, {BAND_SQL}, count(*) AS docs, count(*) FILTER (WHERE x.key = y.key) AS survived FROM ky_b{b} x JOIN ln0 USING (doc_id) LEFT JOIN ky_{e}{b} y USING (doc_id) GROUP BY ALL")
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(out)


def tradeoff_sql() -> str:
    parts = [TOK, tab(), "bd AS (SELECT doc_id, len(t) AS len, array_to_string(t, ' ') AS body FROM toks)", tops(end="_b")] + [key_of("_b", b, True, name=f"_b{b}") for b in (1, 10, 25)]
    out = [f"SELECT {b} AS bin, {BAND_SQL}, count(*) AS groups, count(*) FILTER (WHERE bodies > 1) AS false_groups FROM (SELECT key, min(len) AS len, count(DISTINCT body) AS bodies FROM ky_b{b} JOIN bd USING (doc_id) GROUP BY key HAVING count(*) > 1) GROUP BY ALL" for b in (1, 10, 25)]
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(out)


@query(robustness_sql())
def i10_robustness(spark, sf):
    ws = Workspace(spark, "robust")
    docs = docs_of(spark, sf)
    t, size = rarity_of(docs, ws)
    return ws.keep(exact.robustness(docs, t, table_rows=size), "robustness")


@query(tradeoff_sql())
def i11_tradeoff(spark, sf):
    ws = Workspace(spark, "tradeoff")
    docs = docs_of(spark, sf)
    t, size = rarity_of(docs, ws)
    return ws.keep(exact.tradeoff(docs, t, table_rows=size), "tradeoff")


# ---- N: non-identical duplicates -----------------------------------------------------------------

VEC_OUT = "SELECT ln.doc_id, ln.day::INT AS pub_day, ln.len::BIGINT AS len, coalesce(string_agg(term_id::VARCHAR, ',' ORDER BY r), '') AS vec FROM ln LEFT JOIN v ON v.doc_id = ln.doc_id GROUP BY ALL"


@query(f"WITH {TOK}, {tab()}, {vec()} {VEC_OUT}")
def n1_vector(spark, sf):
    return signed(spark, sf)[0].select("doc_id", "pub_day", "len", F.array_join("vec", ",").alias("vec"))


def _pairs(n=60, **options):
    return lambda spark, sf: near.pairs(signed(spark, sf, n)[0], n=n, **options)


query(near_sql(f"{LENGTH_OK} AND {SHARE_OK}", 30), "n2_vector30")(_pairs(30))
query(near_sql(f"{LENGTH_OK} AND {SHARE_OK}", 45), "n2_vector45")(_pairs(45))
query(near_sql(f"{SHARE_OK} AND abs(da - db) <= 42"), "n3_date_pairs")(_pairs(date_window=42, len_tol_permille=None))
query(near_sql(f"{SHARE_OK} AND abs(da - db) <= 84"), "n3_date84_pairs")(_pairs(date_window=84, len_tol_permille=None))
query(near_sql(f"{LENGTH_OK} AND {SHARE_OK}"), "n4_length_pairs")(_pairs())
query(near_sql(f"{LENGTH_OK} AND {SHARE_OK} AND abs(da - db) <= 42 AND ma >= 20 AND mb >= 20"), "n5_near_pairs")(_pairs(date_window=42, min_terms=20))
query(near_sql("shared * 1000 >= 800 * least(ma, mb) AND " + LENGTH_OK), "n6_shorter_base")(_pairs(base="shorter"))
query(near_sql("shared >= 48 AND " + LENGTH_OK), "n6_fixed_base")(_pairs(base="fixed"))
query(near_sql(SHARE_OK), "n8_prefix_pairs")(_pairs(len_tol_permille=None))
query(near_sql(f"{LENGTH_OK} AND {SHARE_OK}"), "b1_all_pairs")(_pairs())  # the rows of comparing all pairs, by the exact prefix join; mode="cross" is its baseline in tests
query(near_sql(f"{LENGTH_OK} AND {SHARE_OK} AND abs(da - db) <= 42"), "b12_bins")(_pairs(date_window=42))  # date and length bins, entered by rare ids
query(near_sql(f"{LENGTH_OK} AND {SHARE_OK} AND (ma < 60 OR mb < 60)"), "n11_unequal")(lambda spark, sf: _short_only(spark, sf))


def _short_only(spark, sf):
    sig = signed(spark, sf)[0]
    short = sig.filter("size(vec) < 60").select("doc_id")
    p = near.pairs(sig)
    return p.join(short.select(F.col("doc_id").alias("a"), F.lit(True).alias("sa")), "a", "left").join(short.select(F.col("doc_id").alias("b"), F.lit(True).alias("sb")), "b", "left").filter("sa or sb").select("a", "b", "shared")


COMPARED = f"""WITH {TOK}, {tab()}, {vec()}, full_docs AS (SELECT doc_id FROM sz WHERE m = 60), pre AS (SELECT v.* FROM v JOIN full_docs USING (doc_id) WHERE r <= 13),
cand AS (SELECT DISTINCT x.doc_id AS a, y.doc_id AS b FROM pre x JOIN pre y ON x.term_id = y.term_id AND x.doc_id < y.doc_id),
step AS (SELECT c.a, c.b, x.r, sum((y.term_id IS NOT NULL)::INT) OVER (PARTITION BY c.a, c.b ORDER BY x.r) AS hits, sum((y.term_id IS NOT NULL)::INT) OVER (PARTITION BY c.a, c.b) AS shared FROM cand c JOIN v x ON x.doc_id = c.a LEFT JOIN v y ON y.doc_id = c.b AND y.term_id = x.term_id)
SELECT a, b, max(shared)::INT AS shared, min(r)::INT AS compared, max(shared) >= 48 AS decision FROM step WHERE hits >= 48 OR r - hits >= 13 GROUP BY a, b"""


@query(COMPARED)
def n7_comparisons(spark, sf):
    return cost.comparisons(signed(spark, sf)[0], mode="prefix")


@query(f"WITH {TOK}, {tab()}, {vec()}, {lists_sql()}, {FOUND} SELECT query_id, a, b, shared::INT AS shared FROM found")
def n9_result_pairs(spark, sf):
    return study(spark, sf, padded=False)["found"]


@query(study_sql(f"SELECT query_id, a, b, p.shared::INT AS shared FROM f JOIN ps p USING (a, b)", found_sql("f", 42)))
def n13_padded_result_pairs(spark, sf):
    """Pairs of result lists on padded vectors, as the study settles on."""
    return study(spark, sf)["found"]


@query(f"WITH {TOK}, {tab()}, {vec()}, {PAD}, sp AS (SELECT p.doc_id AS a, q.doc_id AS b, count(*) AS shared FROM padded p JOIN padded q ON p.term_id = q.term_id AND p.doc_id < q.doc_id GROUP BY ALL), w AS (SELECT a, b, shared, x.len AS la, y.len AS lb, p.m AS ma, q.m AS mb FROM sp JOIN pz p ON p.doc_id = a JOIN pz q ON q.doc_id = b JOIN ln x ON x.doc_id = a JOIN ln y ON y.doc_id = b) SELECT a, b, shared::INT AS shared FROM w WHERE {LENGTH_OK} AND {SHARE_OK}")
def n13_padded_pairs(spark, sf):
    sig, docs, t, ws = signed(spark, sf)
    return near.pairs(ws.keep(near.pad(sig, docs, t), "padded"))


@query(near_sql("false").replace("SELECT a, b, shared::INT AS shared FROM met WHERE false", f""", cutp AS (SELECT met.a, met.b, least(ma, mb) AS m, count(*) AS shared FROM met JOIN v x ON x.doc_id = met.a AND x.r <= least(ma, mb) JOIN v y ON y.doc_id = met.b AND y.r <= least(ma, mb) AND x.term_id = y.term_id WHERE {LENGTH_OK} GROUP BY ALL) SELECT a, b, shared::INT AS shared FROM cutp WHERE shared * 1000 >= 800 * m""").replace("  , cutp", ", cutp"))
def n12_truncate(spark, sf):
    return near.truncated_pairs(signed(spark, sf)[0])


@query(f"WITH {TOK}, {tab()}, {vec()}, {PAD} SELECT ln.doc_id, count(term_id)::INT AS size, coalesce(string_agg(term_id::VARCHAR, ',' ORDER BY r), '') AS vec FROM ln LEFT JOIN padded USING (doc_id) GROUP BY ln.doc_id")
def n13_pad(spark, sf):
    sig, docs, t, _ = signed(spark, sf)
    return near.pad(sig, docs, t).select("doc_id", F.size("vec").alias("size"), F.array_join("vec", ",").alias("vec"))


@query(f"WITH {TOK}, {tab()}, {vec()}, f AS (SELECT doc_id, term_id, r FROM v UNION ALL SELECT doc_id, -i AS term_id, m + i AS r FROM (SELECT ln.doc_id, coalesce(m, 0) AS m FROM ln LEFT JOIN sz USING (doc_id)), (SELECT unnest(range(1, 61)) AS i) WHERE m + i <= 60) SELECT doc_id, count(*)::INT AS size, sum(term_id)::BIGINT AS total FROM f GROUP BY doc_id")
def n13_pad_sentinel(spark, sf):
    sig, docs, t, _ = signed(spark, sf)
    return near.pad(sig, docs, t, how="sentinel").select("doc_id", F.size("vec").alias("size"), F.aggregate("vec", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"))


@query(f"WITH {TOK}, {tab()}, {vec()} SELECT ln.doc_id, coalesce(m, 0)::INT AS terms, coalesce(m, 0) >= 20 AS eligible FROM ln LEFT JOIN sz USING (doc_id)")
def n14_guard(spark, sf):
    return signed(spark, sf)[0].select("doc_id", F.size("vec").alias("terms"), (F.size("vec") >= 20).alias("eligible"))


@query(f"WITH {TOK} SELECT doc_id, round(CASE WHEN len(t) = 0 THEN 0.0 ELSE len(list_filter(t, lambda x: regexp_matches(x, '\\p{{N}}'))) / len(t)::DOUBLE END, 6) AS share, sha1(regexp_replace(coalesce(text, ''), '[0-9]+', '0', 'g')) AS masked FROM toks")
def n15_numeric(spark, sf):
    return docs_of(spark, sf).select("doc_id", F.round(tx.numeric_share(tx.tokens_of("text")), 6).alias("share"), tx.number_masked_key(F.col("text")).alias("masked"))


@query(f"WITH {TOK}, {tab()}, {vec()} SELECT ln.doc_id, lpad(printf('%X', least(ln.day, 65535)::BIGINT), 4, '0') || lpad(printf('%X', least(ln.len, 65535)::BIGINT), 4, '0') || coalesce(string_agg(lpad(printf('%X', term_id::BIGINT), 6, '0'), '' ORDER BY r), '') AS packed FROM ln LEFT JOIN v USING (doc_id) GROUP BY ln.doc_id, ln.day, ln.len")
def n18_packed(spark, sf):
    return signed(spark, sf)[0].select("doc_id", F.hex(near.pack(F.col("pub_day"), F.col("len"), F.col("vec"))).alias("packed"))


@query(f"WITH {TOK}, {tab()}, {vec()}, d AS (SELECT doc_id, (day + 30000 * (doc_id % 4))::INT AS day, len FROM ln) SELECT d.doc_id, day > 65535 OR len > 65535 OR coalesce(max(term_id), 0) > 16777215 AS overflow FROM d LEFT JOIN v USING (doc_id) GROUP BY d.doc_id, day, len")
def n18_overflow(spark, sf):
    """Which encodings clamp, with days moved into the far future for some documents."""
    sig = signed(spark, sf)[0].withColumn("pub_day", (F.col("pub_day") + 30000 * (F.col("doc_id") % 4)).cast("int"))
    return sig.select("doc_id", near.overflow(F.col("pub_day"), F.col("len"), F.col("vec")).alias("overflow"))


REACH = "e AS (SELECT a, b FROM p UNION ALL SELECT b, a FROM p), reach AS (SELECT DISTINCT a AS doc_id, a AS seen FROM e UNION SELECT r.doc_id, e.b FROM reach r JOIN e ON e.a = r.seen)"


@query(f"WITH RECURSIVE {TOK}, {tab()}, {vec()}, p AS (SELECT a, b FROM met WHERE {LENGTH_OK} AND {SHARE_OK}), {REACH} SELECT doc_id, min(seen) AS set_id FROM reach GROUP BY doc_id")
def n17_components(spark, sf):
    sig, _, _, ws = signed(spark, sf)
    return groups.components(near.pairs(sig), ws)


@query(f"WITH RECURSIVE {TOK}, {tab()}, {vec()}, p AS (SELECT 0 AS query_id, a, b FROM met WHERE {LENGTH_OK} AND {SHARE_OK}), all_docs AS (SELECT 0 AS query_id, doc_id, row_number() OVER (ORDER BY doc_id) AS rank FROM (SELECT a AS doc_id FROM p UNION SELECT b FROM p)), {walk_sql('p', 'all_docs')} SELECT doc_id, lead AS set_id FROM set_p JOIN mem_p USING (lead)")
def n17_star(spark, sf):
    sig, _, _, ws = signed(spark, sf)
    return groups.star(near.pairs(sig), ws)


@query(study_sql("SELECT query_id, rank, doc_id, lead FROM set_f", found_sql("f", 42)))
def n17_leader_sets(spark, sf):
    return sets_of(study(spark, sf))


@query(f"WITH RECURSIVE {TOK}, {tab()}, {vec()}, p AS (SELECT a, b FROM met WHERE {LENGTH_OK} AND {SHARE_OK}), {REACH}, s AS (SELECT doc_id, min(seen) AS set_id FROM reach GROUP BY doc_id), k AS (SELECT set_id, count(*) AS n FROM s GROUP BY set_id), l AS (SELECT set_id, count(*) AS links FROM p JOIN s ON s.doc_id = p.a GROUP BY set_id) SELECT set_id, n, links * 2 = n * (n - 1) AS is_clique FROM k JOIN l USING (set_id)")
def n17_cliques(spark, sf):
    sig, _, _, ws = signed(spark, sf)
    return groups.cliques(ws.keep(near.pairs(sig), "pairs"), ws)


# ---- taxonomy, presentation ----------------------------------------------------------------------

FEATURES_SQL = """{ft} AS MATERIALIZED (SELECT doc_id, len(t) AS n, array_to_string(t, ' ') AS joined, list_transform(list_filter(string_split(coalesce(text, ''), chr(10)), lambda p: trim(p) <> ''), lambda p: sha1(array_to_string({words}, ' '))) AS paras,
  CASE WHEN len(t) >= 3 THEN list_distinct(list_transform(range(1, len(t) - 1), lambda i: array_to_string(t[i:i + 2], ' '))) ELSE [] END AS grams FROM toks WHERE doc_id IN ({docs}))"""
KINDS_SQL = """SELECT a, b, CASE WHEN s.joined = l.joined THEN 'exact' WHEN starts_with(l.joined, s.joined || ' ') THEN 'excerpt'
  WHEN len(list_filter(s.paras, lambda p: NOT list_contains(l.paras, p))) = 0 AND len(list_filter(l.paras, lambda p: NOT list_contains(s.paras, p))) > 0 THEN 'elaboration'
  WHEN len(s.grams) > 0 AND len(list_intersect(s.grams, l.grams)) * 10 >= len(s.grams) * 9 AND l.n > s.n THEN 'insertion'
  WHEN share >= 0.4 AND share < 0.8 THEN 'focus' ELSE 'other' END AS type FROM (SELECT {cp}.*, CASE WHEN x.n > y.n THEN y ELSE x END AS s, CASE WHEN x.n > y.n THEN x ELSE y END AS l FROM {cp} JOIN {ft} x ON x.doc_id = a JOIN {ft} y ON y.doc_id = b)"""
TYPED = f"WITH {TOK}, {tab()}, {vec()}, cp AS (SELECT a, b, shared / greatest(ma, mb)::DOUBLE AS share FROM met WHERE shared * 1000 >= 400 * greatest(ma, mb)), {FEATURES_SQL.format(ft='ft', docs='SELECT a FROM cp UNION SELECT b FROM cp', words=words('p'))} {KINDS_SQL.format(cp='cp', ft='ft')}"


WHOLE = f"""WITH {TOK}, {tab()}, {vec()}, {FEATURES_SQL.format(ft='ft', docs='SELECT doc_id FROM documents', words=words('p'))},
gr AS (SELECT doc_id, unnest(grams) AS g, len(grams) AS m FROM ft), pa AS (SELECT doc_id, unnest(list_distinct(paras)) AS g, len(list_distinct(paras)) AS m FROM ft),
gp AS (SELECT x.doc_id AS a, y.doc_id AS b FROM gr x JOIN gr y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY x.doc_id, y.doc_id, x.m, y.m HAVING count(*) * 1000 >= 900 * least(x.m, y.m)),
pp AS (SELECT x.doc_id AS a, y.doc_id AS b FROM pa x JOIN pa y ON x.g = y.g AND x.doc_id < y.doc_id GROUP BY x.doc_id, y.doc_id, x.m, y.m HAVING count(*) >= least(x.m, y.m)),
al AS (SELECT a, b FROM gp UNION SELECT a, b FROM pp UNION SELECT x.doc_id, y.doc_id FROM ft x JOIN ft y ON x.joined = y.joined AND x.doc_id < y.doc_id UNION SELECT a, b FROM met WHERE shared * 1000 >= 400 * greatest(ma, mb)),
cp AS (SELECT a, b, coalesce(met.shared, 0) / greatest(coalesce(p.m, 0), coalesce(q.m, 0), 1)::DOUBLE AS share FROM al LEFT JOIN met USING (a, b) LEFT JOIN sz p ON p.doc_id = a LEFT JOIN sz q ON q.doc_id = b)
{KINDS_SQL.format(cp='cp', ft='ft')}"""


@query(WHOLE)
def x_taxonomy_whole(spark, sf):
    """Types of all pairs, found by content as well as by the vectors, so that a short excerpt of a long text is among them."""
    sig, docs, _, ws = signed(spark, sf)
    return taxonomy.typed(docs, near.block_pairs(sig, ws, 400, len_tol_permille=None, also=("longest",)), ws)


def with_share(pairs: DataFrame, sig: DataFrame) -> DataFrame:
    """pairs(a, b) plus share: the overlap of the vectors as a fraction of the larger."""
    vec = lambda p: sig.select(F.col("doc_id").alias(p), F.col("vec").alias(f"{p}_vec"))
    longest = F.greatest(F.size("a_vec"), F.size("b_vec"), F.lit(1))
    return pairs.join(vec("a"), "a").join(vec("b"), "b").select("a", "b", (near.shared_count(F.col("a_vec"), F.col("b_vec")) / longest).alias("share"))


def typed_in_results(results: DataFrame, sig: DataFrame, docs: DataFrame, ws: Workspace, name: str) -> DataFrame:
    """(query_id, a, b, type) of all pairs inside each result list; the overlap of vectors bounds ``focus`` alone."""
    listed = results.select("query_id", "doc_id")
    met = listed.withColumnRenamed("doc_id", "a").join(listed.withColumnRenamed("doc_id", "b"), "query_id").filter("a < b")
    met = ws.keep(met, f"met_{name}")
    kinds = taxonomy.classify(with_share(met.select("a", "b").distinct(), sig), docs.join(listed.select("doc_id").distinct(), "doc_id", "left_semi"))
    return met.join(kinds, ["a", "b"]).select("query_id", "a", "b", "type")


@query(TYPED)
def x_taxonomy_pairs(spark, sf):
    sig, docs, _, ws = signed(spark, sf)
    return taxonomy.typed(docs, near.block_pairs(sig, ws, 400, len_tol_permille=None, also=("longest",)), ws, whole=False)


def census_sql() -> str:
    parts = [TOK, tab(), vec(), ASKED.replace("LIMIT 60", "LIMIT 25").replace("item_id < 40", "item_id < 25"), f"qt AS (SELECT DISTINCT query_id, term FROM (SELECT query_id, unnest({words('text')}) AS term FROM asked))"]
    parts += [f"tl AS (SELECT doc_id, CASE WHEN contains(text, chr(10)) THEN substr(text, 1, instr(text, chr(10)) - 1) ELSE '' END AS title FROM toks)"]
    out = []
    for c, asks, member in (("A", "query_id < 25", "doc_id % 1000 < 933"), ("B", "query_id >= 1000", "true")):
        parts += [
            f"sc{c} AS (SELECT q.query_id, d.doc_id, sum(round(idf * 1000000)::BIGINT)::BIGINT AS score FROM qt q JOIN tab USING (term) JOIN (SELECT DISTINCT doc_id, term FROM tok WHERE {member}) d USING (term) WHERE {asks} GROUP BY ALL)",
            f"res{c} AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, doc_id) AS rank FROM sc{c}) WHERE rank <= 20)",
            f"lp{c} AS MATERIALIZED (SELECT DISTINCT x.doc_id AS a, y.doc_id AS b FROM res{c} x JOIN res{c} y ON x.query_id = y.query_id AND x.doc_id < y.doc_id)",
            f"cp{c} AS (SELECT a, b, coalesce(met.shared, 0) / greatest(coalesce(p.m, 0), coalesce(q.m, 0), 1)::DOUBLE AS share FROM lp{c} LEFT JOIN met USING (a, b) LEFT JOIN sz p ON p.doc_id = a LEFT JOIN sz q ON q.doc_id = b)",
            FEATURES_SQL.format(ft=f"ft{c}", docs=f"SELECT doc_id FROM res{c}", words=words("p")),
            f"ty{c} AS MATERIALIZED ({KINDS_SQL.format(cp=f'cp{c}', ft=f'ft{c}')})",
            f"tp{c} AS MATERIALIZED (SELECT x.query_id, t.a, t.b, t.type FROM ty{c} t JOIN res{c} x ON x.doc_id = t.a JOIN res{c} y ON y.doc_id = t.b AND y.query_id = x.query_id WHERE t.type <> 'other')",
            walk_sql(f"tp{c}", f"res{c}"),
            f"la{c} AS MATERIALIZED (SELECT t.query_id, s.lead, t.type, t.a, t.b FROM tp{c} t JOIN set_tp{c} s ON s.query_id = t.query_id AND s.doc_id = t.a)",
            f"me{c} AS MATERIALIZED (SELECT DISTINCT query_id, lead, type, unnest([a, b]) AS doc_id FROM la{c})"]
        out += [f"SELECT '{c}' AS collection, 'sets_' || type AS measure, count(DISTINCT (query_id, lead)) AS value FROM la{c} GROUP BY type", f"SELECT '{c}', 'docs_' || type, count(*) FROM me{c} GROUP BY type",
            f"SELECT '{c}', unnest(['returned', 'queries']), unnest([count(*), count(DISTINCT query_id)]) FROM res{c}",
            f"SELECT '{c}', unnest(['sets', 'docs', 'with_sets']), unnest([count(DISTINCT (query_id, lead)), count(DISTINCT (query_id, doc_id)), count(DISTINCT query_id)]) FROM me{c}",
            f"SELECT '{c}', unnest(['pairs', 'same_title']), unnest([count(*), count(*) FILTER (WHERE x.title = y.title)]) FROM tp{c} t JOIN tl x ON x.doc_id = t.a JOIN tl y ON y.doc_id = t.b WHERE type = 'exact'"]
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n" + " UNION ALL ".join(out)


@query(census_sql())
def w1_census(spark, sf):
    """(collection, measure, value): 25 benchmark queries on A, 25 user turns on B, top 20, types of duplicate sets."""
    sig, docs, t, ws = signed(spark, sf)
    titles = docs.select("doc_id", tx.split_title(F.col("text"))[0].alias("title"))
    both = asked(spark, sf, 25, 25)
    out = []
    for name, qs, ds in (("A", both.filter("query_id < 25"), docs.filter("doc_id % 1000 < 933")), ("B", both.filter("query_id >= 1000"), docs)):
        res = ws.keep(search.ranked_lists(qs, ds, t), f"results_{name}")
        typed = ws.keep(typed_in_results(res, sig, docs, ws, name).filter("type <> 'other'"), f"typed_{name}")
        found = taxonomy.census(typed, ws.keep(groups.leader_sets(res, typed.select("query_id", "a", "b")), f"sets_{name}"), res, titles)
        rows = [found["types"].select(F.explode(F.array(*[F.struct(F.concat(F.lit(f"{c}_"), "type").alias("measure"), F.col(c).alias("value")) for c in ("sets", "docs")])).alias("m")).select("m.*")]
        rows += [found["totals"].unpivot([], ["returned", "queries", "sets", "docs", "with_sets"], "measure", "value"), found["titles"].unpivot([], ["pairs", "same_title"], "measure", "value")]
        out += [x.select(F.lit(name).alias("collection"), "measure", "value") for x in rows]
    return ws.keep(reduce(lambda a, b: a.unionByName(b), out), "census")


def _sets_with(spark, sf):
    s = study(spark, sf)
    return sets_of(s), s["sig"].select("doc_id", "pub_day", "len")


def shown_sql(select: str) -> str:
    return study_sql(select, found_sql("f", 42))


@query(shown_sql("SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY lr, rank, doc_id)::INT AS display_pos, (rank > lr)::INT AS indent, doc_id FROM (SELECT *, min(rank) OVER (PARTITION BY query_id, lead) AS lr FROM set_f)"))
def p1_nested(spark, sf):
    return present.nested(_sets_with(spark, sf)[0])


def _pick(by):
    def run(spark, sf):
        sets, docs = _sets_with(spark, sf)
        return present.pick(sets, by, None if by == "best_rank" else docs)

    return run


for _name, _by, _order in (("p2_best_rank", "best_rank", "rank"), ("p3_first", "first_published", "day"), ("p3_last", "last_published", "day DESC"), ("p4_longest", "longest", "len DESC")):
    query(shown_sql(f"SELECT query_id, lead, doc_id FROM (SELECT query_id, lead, doc_id, row_number() OVER (PARTITION BY query_id, lead ORDER BY {_order}, doc_id) AS i FROM set_f JOIN ln USING (doc_id)) WHERE i = 1"), _name)(_pick(_by))


@query(shown_sql("SELECT query_id, rank, doc_id, lead FROM (SELECT *, row_number() OVER (PARTITION BY query_id, lead ORDER BY rank, doc_id) AS i FROM set_f) WHERE i > 1"))
def p5_suppressed(spark, sf):
    return present.suppressed(_sets_with(spark, sf)[0])


# ---- baselines -----------------------------------------------------------------------------------


@query("SELECT sha1(coalesce(text, '')) AS key, count(*) AS n FROM documents GROUP BY 1 HAVING count(*) > 1")
def b2_text_hash(spark, sf):
    return baselines.text_hash(docs_of(spark, sf))


@query(f"WITH {TOK} SELECT sha1(array_to_string(t, ' ')) AS key, count(*) AS n FROM toks GROUP BY 1 HAVING count(*) > 1")
def b2_token_hash(spark, sf):
    return baselines.text_hash(docs_of(spark, sf), normalized=True)


GRAMS = f"WITH {TOK}, g AS (SELECT doc_id, CASE WHEN len(t) >= 5 THEN list_distinct(list_transform(range(1, len(t) - 3), lambda i: array_to_string(t[i:i + 4], ' '))) ELSE [] END AS s FROM toks), u AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM g), c AS (SELECT p.doc_id AS a, q.doc_id AS b, p.n AS na, q.n AS nb, count(*) AS shared FROM u p JOIN u q ON p.x = q.x AND p.doc_id < q.doc_id GROUP BY ALL) "


@query(GRAMS + "SELECT a, b, round(shared / (na + nb - shared)::DOUBLE, 6) AS score FROM c WHERE shared * 1000 >= 500 * (na + nb - shared)")
def b3_resemblance(spark, sf):
    return baselines.resemblance(docs_of(spark, sf)).withColumn("score", F.round("score", 6))


@query(GRAMS + "SELECT a, b, round(shared / least(na, nb)::DOUBLE, 6) AS score FROM c WHERE shared * 1000 >= 800 * least(na, nb)")
def b4_containment(spark, sf):
    return baselines.containment(docs_of(spark, sf)).withColumn("score", F.round("score", 6))


@query()
def b5_minhash(spark, sf):
    return baselines.minhash(docs_of(spark, sf))


@query(f"WITH {TOK}, {tab()}, i AS (SELECT DISTINCT doc_id, term FROM tok JOIN tab USING (term) WHERE idf BETWEEN 0.3 AND 0.7), k AS (SELECT doc_id, sha1(string_agg(term, ' ' ORDER BY term)) AS key FROM i GROUP BY doc_id) SELECT d.doc_id, key FROM documents d LEFT JOIN k USING (doc_id)")
def b6_idf_band_hash(spark, sf):
    docs = docs_of(spark, sf)
    return baselines.idf_band_hash(docs, rarity.rarity_table(docs))


@query(f"WITH {TOK}, {tab()}, {tops()}, {keys()} SELECT key, len::BIGINT AS len, count(*) AS n FROM sig WHERE key IS NOT NULL GROUP BY ALL HAVING count(*) > 1")
def b7_two_pass(spark, sf):
    docs = docs_of(spark, sf)
    t = rarity.policy("two_pass", [("now", docs)])["now"]
    return exact.groups(exact.signature(docs, t))


@query("WITH " + TOK + ", " + tab(name="meta") + ", " + tab(name="dom", where="lang = 'en'") + " SELECT 'meta' AS scope, count(*)::BIGINT AS terms, round(max(idf), 6) AS max_idf FROM meta UNION ALL SELECT 'domain', count(*)::BIGINT, round(max(idf), 6) FROM dom")
def b8_meta_or_domain(spark, sf):
    docs = docs_of(spark, sf)
    one = lambda d, name: rarity.rarity_table(d).agg(F.count("*").alias("terms"), F.round(F.max("idf"), 6).alias("max_idf")).select(F.lit(name).alias("scope"), "terms", "max_idf")
    return one(docs, "meta").unionByName(one(docs.filter("lang = 'en'"), "domain"))


@query(f"""WITH {TOK}, {tab(name='meta')}, {tab(name='dom', where="lang = 'en'")}, tok_en AS (SELECT * FROM tok WHERE lang = 'en'),
{tops(tab='meta', end='_m', tok='tok_en')}, {tops(tab='dom', end='_d', tok='tok_en')}, {key_of('_m')}, {key_of('_d')}
SELECT count(*) AS docs, count(m.key) AS signed_meta, count(d.key) AS signed_domain, count(*) FILTER (WHERE m.key IS DISTINCT FROM d.key) AS changed FROM (SELECT doc_id FROM toks WHERE lang = 'en') LEFT JOIN ky_m m USING (doc_id) LEFT JOIN ky_d d USING (doc_id)""")
def b8_signatures_by_scope(spark, sf):
    """Six-term keys of one domain's documents under the meta-collection's table and under the domain's own."""
    ws = Workspace(spark, "scope")
    docs = docs_of(spark, sf)
    own = docs.filter("lang = 'en'")
    meta, dom = (ws.keep(exact.signature(own, rarity.rarity_table(d)), name).select("doc_id", F.col("key").alias(name)) for d, name in ((docs, "meta"), (own, "domain")))
    return meta.join(dom, "doc_id").agg(F.count("*").alias("docs"), F.count("meta").alias("signed_meta"), F.count("domain").alias("signed_domain"), F.count_if(~F.col("meta").eqNullSafe(F.col("domain"))).alias("changed"))


@query(f"SELECT period, p.n, round(p.r - t.r, 5) AS overstated FROM ({ORACLES['c2_plain']}) p JOIN ({ORACLES['c1_spearman']}) t USING (period)")
def b9_ties_ignored(spark, sf):
    """What ignoring ties adds to the coefficient."""
    ws = Workspace(spark, "ties")
    docs = docs_of(spark, sf)
    plain, true = (ws.keep(drift.rank_table(docs, ("alpha",), f).select("period", "n", F.round("r", 6).alias(c)), c) for f, c in ((rankcorr.spearman_plain, "plain"), (rankcorr.spearman_ties, "ties")))
    return plain.join(true.drop("n"), "period").select("period", "n", F.round(F.col("plain") - F.col("ties"), 5).alias("overstated"))


@query(f"WITH {TOK}, {WORDS} SELECT a, b, shared::BIGINT AS shared FROM wc WHERE shared * 1000 >= 800 * greatest(ma, mb)")
def b11_word_containment(spark, sf):
    return baselines.word_containment(docs_of(spark, sf))


@query(f"WITH {TOK}, {WORDS} SELECT a, b, shared::BIGINT AS shared FROM wc WHERE shared * 1000 >= 800 * least(ma, mb)")
def b11_word_containment_shorter(spark, sf):
    return baselines.word_containment(docs_of(spark, sf), base="shorter")


# ---- measures and workloads ----------------------------------------------------------------------


@query(f"WITH {TOK}, {tab()}, {vec()}, {lists_sql()} SELECT query_id, rank, doc_id, score FROM res")
def w6_results(spark, sf):
    sig, docs, t, ws = signed(spark, sf)
    return lists(spark, sf, docs, t, ws)


def judged(spark, sf, date_window: int = 84, **options) -> tuple[dict, DataFrame, DataFrame]:
    """The study, found sets and judged sets; twelve weeks is the window of the main table."""
    s = study(spark, sf, date_window=date_window, **options)
    return s, sets_of(s), sets_of(s, truth_pairs(s))


@query(study_sql(agree_sql("f", "overlap"), found_sql("f", 84), truth=True))
def m1_agreement(spark, sf):
    """Duplicate sets found, missed and over-identified, by half."""
    s, found, truth = judged(spark, sf)
    return s["ws"].keep(evaluate.agreement(found, truth, by=evaluate.half()), "agreement")


@query(study_sql(f"SELECT half, count(*) FILTER (WHERE f AND t) AS agree, count(*) FILTER (WHERE NOT f) AS misses, count(*) FILTER (WHERE NOT t) AS over FROM (SELECT {HALF} AS half, x.a IS NOT NULL AS f, y.a IS NOT NULL AS t FROM f x FULL JOIN truth y USING (query_id, a, b)) GROUP BY half", found_sql("f", 84)))
def m1_pair_agreement(spark, sf):
    """The same on linked pairs."""
    s = study(spark, sf, date_window=84)
    keyed = lambda d, c: d.select("query_id", "a", "b", F.lit(True).alias(c))
    both = keyed(s["found"], "f").join(keyed(truth_pairs(s), "t"), ["query_id", "a", "b"], "full_outer")
    return both.groupBy(evaluate.half()).agg(F.count_if(F.col("f") & F.col("t")).alias("agree"), F.count_if(F.col("f").isNull()).alias("misses"), F.count_if(F.col("t").isNull()).alias("over"))


MATCHES = ("exact", "overlap", "pairs")


@query(study_sql(" UNION ALL ".join(f"SELECT '{m}' AS match, half, agree, misses, over, round(r, 6) AS recall, round(p, 6) AS precision, round(2 * p * r / nullif(p + r, 0), 6) AS f1 FROM (SELECT *, agree / nullif(agree + misses, 0)::DOUBLE AS r, agree / nullif(agree + over, 0)::DOUBLE AS p FROM ({agree_sql('f', m)}))" for m in MATCHES), found_sql("f", 84), truth=True))
def m2_precision_recall(spark, sf):
    s, found, truth = judged(spark, sf)
    out = [evaluate.precision_recall(evaluate.agreement(found, truth, m, evaluate.half())).withColumn("match", F.lit(m)) for m in MATCHES]
    rows = reduce(lambda a, b: a.unionByName(b), out)
    return s["ws"].keep(rows.select("match", "half", "agree", "misses", "over", *[F.round(c, 6).alias(c) for c in ("recall", "precision", "f1")]), "measures")


LOOSE = 200  # in thousandths: at the usual ratio the stand-in truth knows no over-identified set


@query(study_sql(f"""SELECT cause, count(*) AS sets FROM (SELECT CASE WHEN NOT EXISTS (SELECT 1 FROM mem_g g WHERE g.query_id = o.query_id AND len(list_intersect(g.members, o.members)) > 1) THEN 'date window'
  WHEN EXISTS (SELECT 1 FROM toks WHERE list_contains(o.members, doc_id) AND len(t) > 0 AND len(list_filter(t, lambda x: regexp_matches(x, '\\p{{N}}'))) / len(t)::DOUBLE > 0.01) THEN 'numeric' ELSE 'debatable' END AS cause
  FROM mem_f o WHERE NOT EXISTS (SELECT 1 FROM mem_truth t WHERE t.query_id = o.query_id AND len(list_intersect(t.members, o.members)) > 1)) GROUP BY cause""", found_sql("f", 84, LOOSE), found_sql("g", 42, LOOSE), truth=True))
def m3_failures(spark, sf):
    """Causes of the sets over-identified at a loose ratio: gone in six weeks, numeric, or debatable."""
    s, found, truth = judged(spark, sf, ratio_permille=LOOSE)
    narrow = sets_of(s, s["ws"].keep(near.pairs_in_results(s["results"], s["sig"], date_window=42, ratio_permille=LOOSE), "narrow"))
    numeric = s["docs"].filter(tx.numeric_share(tx.tokens_of("text")) > 0.01).select("doc_id")
    return evaluate.failures(found, truth, narrow, numeric)


BOTH_SETS = (("judged", "truth"), ("found", "f"))


@query(study_sql(" UNION ALL ".join(f"SELECT '{side}' AS side, {HALF} AS half, count(*) AS queries, count(m) AS with_sets, count(*) - count(m) AS without_sets FROM (SELECT DISTINCT query_id FROM res) LEFT JOIN (SELECT DISTINCT query_id, 1 AS m FROM mem_{name}) USING (query_id) GROUP BY ALL" for side, name in BOTH_SETS), found_sql("f", 84), truth=True))
def m4_query_split(spark, sf):
    """Queries with and without duplicate sets by half, judged and found."""
    s, found, truth = judged(spark, sf)
    one = lambda sets, side: evaluate.query_split(s["results"], sets, evaluate.half()).withColumn("side", F.lit(side))
    return one(truth, "judged").unionByName(one(found, "found"))


@query(study_sql(" UNION ALL ".join(f"SELECT '{side}' AS side, {HALF} AS half, len(members)::INT AS size, count(*) AS sets FROM mem_{name} GROUP BY ALL" for side, name in BOTH_SETS), found_sql("f", 84), truth=True))
def m5_size_hist(spark, sf):
    """Sets by size and half, judged and found."""
    _, found, truth = judged(spark, sf)
    one = lambda sets, side: evaluate.size_hist(sets, evaluate.half()).withColumn("side", F.lit(side))
    return one(truth, "judged").unionByName(one(found, "found"))


@query(f"WITH {TOK}, {tab()}, {vec()} SELECT count(*) AS docs, max(4 + 3 * coalesce(m, 0))::INT AS max_bytes, sum(4 + 3 * coalesce(m, 0))::BIGINT AS total_bytes FROM ln LEFT JOIN sz USING (doc_id)")
def m9_bytes(spark, sf):
    return cost.signature_bytes(signed(spark, sf)[0])


@query(COMPARED.replace("SELECT a, b, max(shared)::INT", ", o AS (SELECT a, b, max(shared)::INT").replace("GROUP BY a, b", "GROUP BY a, b) SELECT count(*) AS pairs, round(avg(compared) FILTER (WHERE NOT decision), 6) AS mean_reject, round(avg(compared) FILTER (WHERE decision), 6) AS mean_accept, round(avg(compared) / 60, 6) AS c FROM o"))
def m10_comparisons(spark, sf):
    return cost.comparison_summary(cost.comparisons(signed(spark, sf)[0], mode="prefix")).select("pairs", *[F.round(c, 6).alias(c) for c in ("mean_reject", "mean_accept", "c")])


def funnel_sql(top):
    return f"""WITH {TOK}, {tab()}, {vec()}, {lists_sql(top)}, pr AS (SELECT x.query_id, x.doc_id AS a, y.doc_id AS b, p.len AS la, q.len AS lb, p.day AS da, q.day AS db, coalesce(met.shared, 0) AS shared, coalesce(sa.m, 0) AS ma, coalesce(sb.m, 0) AS mb FROM res x JOIN res y ON x.query_id = y.query_id AND x.doc_id < y.doc_id JOIN ln p ON p.doc_id = x.doc_id JOIN ln q ON q.doc_id = y.doc_id LEFT JOIN met ON met.a = x.doc_id AND met.b = y.doc_id LEFT JOIN sz sa ON sa.doc_id = x.doc_id LEFT JOIN sz sb ON sb.doc_id = y.doc_id),
f AS (SELECT *, abs(da - db) <= 42 AS d, {LENGTH_OK} AS l, greatest(ma, mb) > 0 AND {SHARE_OK} AS s FROM pr)
SELECT unnest(['all', 'date', 'length', 'vector']) AS stage, unnest([count(*), count(*) FILTER (WHERE d), count(*) FILTER (WHERE d AND l), count(*) FILTER (WHERE d AND l AND s)]) AS pairs FROM f"""


def _funnel(top):
    def run(spark, sf):
        s = study(spark, sf, top, padded=False)
        return cost.funnel(s["results"], s["sig"])

    return run


for _top in (20, 100, 500):
    query(funnel_sql(_top), "m11_funnel" if _top == 20 else f"w11_funnel_{_top}")(_funnel(_top))


@query(f"WITH {TOK}, {WORDS}, r AS (SELECT a, b, shared * 1000 / greatest(ma, mb) AS q FROM wc) SELECT count(*) FILTER (WHERE q >= 800) AS both, count(*) FILTER (WHERE q >= 700 AND q < 800) AS one, round(count(*) FILTER (WHERE q >= 800) / count(*) FILTER (WHERE q >= 700)::DOUBLE, 6) AS share_agreed, count(*) FILTER (WHERE q >= 750) AS final_pairs FROM r")
def m12_arbitration(spark, sf):
    """Three stand-in judges: the word definition at 70, 80 and 75 %."""
    docs = docs_of(spark, sf)
    ws = Workspace(spark, "judges")
    loose = ws.keep(setjoin.set_pairs(baselines.word_sets(docs), 700, "longer", ws), "loose")  # holds the pairs of the stricter judges
    judge = lambda p: loose.filter(setjoin.decide(F.col("shared"), F.col("na"), F.col("nb"), p)).select("a", "b")
    final, raw = evaluate.arbitrate(*[judge(p) for p in (700, 800, 750)])
    return raw.crossJoin(final.agg(F.count("*").alias("final_pairs"))).withColumn("share_agreed", F.round("share_agreed", 6))


@query(f"WITH {TOK}, {tab()}, {vec()}, {lists_sql()} SELECT count(*) AS examined, count(DISTINCT doc_id) AS distinct_docs, round(avg(len), 6) AS mean_len FROM res JOIN ln USING (doc_id)")
def m13_describe(spark, sf):
    s = study(spark, sf, padded=False)
    return evaluate.describe(s["results"], s["sig"].select("doc_id", "len")).withColumn("mean_len", F.round("mean_len", 6))


@query(f"WITH {TOK}, c AS (SELECT doc_id, len(t) AS n FROM toks) SELECT 'A' AS collection, count(*) AS docs, sum(n)::BIGINT AS tokens FROM c WHERE doc_id % 1000 < 933 UNION ALL SELECT 'B', count(*), sum(n)::BIGINT FROM c")
def w2_sizes(spark, sf):
    d = docs_of(spark, sf).select("doc_id", tx.body_length("text").alias("n"))
    one = lambda x, name: x.agg(F.count("*").alias("docs"), F.sum("n").alias("tokens")).select(F.lit(name).alias("collection"), "docs", "tokens")
    return one(d.filter("doc_id % 1000 < 933"), "A").unionByName(one(d, "B"))


PAGE_SQL = f"SELECT page_id AS doc_id, 'x' AS lang, 'x' AS source, {BODY_SQL} AS text FROM pages"


@query(f"WITH documents AS ({PAGE_SQL}), {TOK}, {tab()}, {tops()}, {keys()} SELECT key, len::BIGINT AS len, count(*) AS n FROM sig WHERE key IS NOT NULL GROUP BY ALL HAVING count(*) > 1")
def w5_pages(spark, sf):
    pages = tx.split_page(table(spark, sf, "pages")).select(F.col("page_id").alias("doc_id"), F.col("body").alias("text"))
    return exact.groups(exact.signature(pages, rarity.rarity_table(pages)))


@query(study_sql(" UNION ALL ".join(f"SELECT {d} AS days, * FROM ({agree_sql(f'f{d}', 'overlap')})" for d in (84, 42)), found_sql("f84", 84), found_sql("f42", 42), truth=True))
def w9_windows(spark, sf):
    """Sets against the judged ones under twelve and six weeks, by half."""
    s, found, truth = judged(spark, sf)
    narrow = sets_of(s, found_again(s, 42))
    one = lambda sets, days: evaluate.agreement(sets, truth, by=evaluate.half()).withColumn("days", F.lit(days))
    return s["ws"].keep(one(found, 84).unionByName(one(narrow, 42)), "windows")


W10_SQL = f"""WITH {TOK}, {tab()}, {vec()}, {PAD},
dw AS MATERIALIZED (SELECT doc_id, hash(w) AS w, m FROM (SELECT doc_id, unnest(list_distinct(t)) AS w, len(list_distinct(t)) AS m FROM toks)), wc AS (SELECT a.doc_id AS a, b.doc_id AS b, a.m AS ma, b.m AS mb, count(*) AS shared FROM dw a JOIN dw b ON a.w = b.w AND a.doc_id < b.doc_id GROUP BY ALL),
tr AS MATERIALIZED (SELECT a, b FROM wc WHERE shared * 1000 >= 800 * greatest(ma, mb)),
sd AS MATERIALIZED (SELECT ln.doc_id, len, coalesce(m, 0) AS m FROM ln LEFT JOIN sz USING (doc_id)),
two AS (SELECT x.doc_id AS a, y.doc_id AS b, x.len AS la, y.len AS lb, x.m AS ma, y.m AS mb FROM sd x JOIN sd y ON x.doc_id < y.doc_id AND abs(x.len - y.len) * 1000 <= 200 * greatest(x.len, y.len) AND x.len > 0 AND y.len > 0),
pd AS (SELECT p.doc_id AS a, q.doc_id AS b, count(*) AS shared FROM padded p JOIN padded q ON p.term_id = q.term_id AND p.doc_id < q.doc_id GROUP BY ALL),
tcut AS (SELECT met.a, met.b FROM met JOIN v x ON x.doc_id = met.a AND x.r <= least(ma, mb) JOIN v y ON y.doc_id = met.b AND y.r <= least(ma, mb) AND x.term_id = y.term_id WHERE {LENGTH_OK} GROUP BY met.a, met.b, ma, mb HAVING count(*) * 1000 >= 800 * least(ma, mb)),
opt AS MATERIALIZED (SELECT 'unequal' AS option, a, b FROM met WHERE {LENGTH_OK} AND {SHARE_OK} UNION ALL SELECT 'truncate', a, b FROM tcut
  UNION ALL SELECT 'pad', two.a, two.b FROM two JOIN pd USING (a, b) JOIN pz p ON p.doc_id = two.a JOIN pz q ON q.doc_id = two.b WHERE pd.shared * 1000 >= 800 * greatest(p.m, q.m)
  UNION ALL SELECT 'pad_sentinel', two.a, two.b FROM two LEFT JOIN met USING (a, b) WHERE coalesce(met.shared, 0) + least(60 - two.ma, 60 - two.mb) >= 48),
names AS (SELECT unnest(['unequal', 'truncate', 'pad', 'pad_sentinel']) AS option),
j AS (SELECT coalesce(o.option, t.option) AS option, coalesce(o.a, t.a) AS a, coalesce(o.b, t.b) AS b, o.a IS NOT NULL AS f, t.a IS NOT NULL AS t FROM opt o FULL JOIN (SELECT option, a, b FROM names, tr) t ON o.option = t.option AND o.a = t.a AND o.b = t.b)
SELECT option, CASE WHEN least(p.m, q.m) < 20 THEN 'below 20' WHEN least(p.m, q.m) < 60 THEN '20 to 59' ELSE '60' END AS band, count(*) FILTER (WHERE f AND t) AS agree, count(*) FILTER (WHERE NOT f) AS misses, count(*) FILTER (WHERE NOT t) AS over FROM j JOIN sd p ON p.doc_id = a JOIN sd q ON q.doc_id = b GROUP BY ALL"""


@query(W10_SQL)
def w10_short_documents(spark, sf):
    """(option, band, agree, misses, over) of each short-document option against the word definition, by the smaller vector."""
    sig, docs, t, ws = signed(spark, sf)
    truth = ws.keep(baselines.word_containment(docs, 800, min_words=1), "truth").select("a", "b", F.lit(True).alias("t"))
    sizes = sig.select("doc_id", F.size("vec").alias("m"))
    out = []
    padded = lambda how: ws.keep(near.pad(sig, docs, t, how=how), f"padded_{how}")
    options = {"unequal": lambda: (sig, "longer"), "truncate": lambda: (sig, "truncate"), "pad": lambda: (padded("own"), "longer"), "pad_sentinel": lambda: (padded("sentinel"), "longer")}
    for name, vectors in options.items():
        vecs, base = vectors()
        p = near.block_pairs(vecs, ws, base=base)
        both = p.select("a", "b", F.lit(True).alias("f")).join(truth, ["a", "b"], "full_outer")
        m = both.join(sizes.select(F.col("doc_id").alias("a"), F.col("m").alias("ma")), "a").join(sizes.select(F.col("doc_id").alias("b"), F.col("m").alias("mb")), "b")
        band = F.when(F.least("ma", "mb") < 20, "below 20").when(F.least("ma", "mb") < 60, "20 to 59").otherwise("60")
        counts = m.groupBy(band.alias("band")).agg(F.count_if(F.col("f") & F.col("t")).alias("agree"), F.count_if(F.col("f").isNull()).alias("misses"), F.count_if(F.col("t").isNull()).alias("over")).select(F.lit(name).alias("option"), "band", "agree", "misses", "over")
        out.append(ws.keep(counts, f"short_{name}"))  # one by one: the shuffles and links of an option go before the next
        for done in [x for x in ws.written if x.startswith(("classes", "met_", "padded"))]:
            ws.drop(done)
    return reduce(lambda a, b: a.unionByName(b), out)


SHARES = (250, 500, 1000)  # of 1,000 documents


@query(f"WITH {TOK}, {tab()}, {vec()}, pre AS (SELECT v.* FROM v JOIN sz USING (doc_id) WHERE m = 60 AND r <= 13), cand AS MATERIALIZED (SELECT DISTINCT x.doc_id AS a, y.doc_id AS b FROM pre x JOIN pre y ON x.term_id = y.term_id AND x.doc_id < y.doc_id) " + " UNION ALL ".join(f"SELECT {k} AS share, (SELECT count(*) FROM documents WHERE doc_id % 1000 < {k}) AS docs, (SELECT count(*) FROM met WHERE ma = 60 AND mb = 60 AND a % 1000 < {k} AND b % 1000 < {k}) AS sharing, (SELECT count(*) FROM cand WHERE a % 1000 < {k} AND b % 1000 < {k}) AS candidates, (SELECT count(*) FROM met WHERE ma = 60 AND mb = 60 AND shared >= 48 AND a % 1000 < {k} AND b % 1000 < {k}) AS duplicates" for k in SHARES))
def w11_growth(spark, sf):
    """Pairs of full vectors as the collection grows: sharing any id, meeting by prefix, and duplicates."""
    sig, _, _, ws = signed(spark, sf)
    docs = reduce(lambda a, b: a.unionByName(b), [sig.agg(F.lit(k).alias("share"), F.count_if(F.col("doc_id") % 1000 < k).alias("docs")) for k in SHARES])
    return docs.join(vecjoin.shares_met(sig, SHARES, ws), "share").select("share", "docs", "sharing", "candidates", "duplicates")


@query("WITH k AS (SELECT sha1(regexp_replace(piece, '[0-9]+', '0', 'g')) AS masked, count(*) AS pieces, count(DISTINCT piece) AS texts FROM (SELECT unnest(string_split(coalesce(html, ''), '<')) AS piece FROM pages) WHERE regexp_matches(piece, '[0-9]') GROUP BY 1) SELECT masked, pieces, texts FROM k WHERE texts > 1")
def w12_templates(spark, sf):
    """Pieces of pages, from tag to tag, that differ in numbers alone; no two whole documents do."""
    pieces = table(spark, sf, "pages").select(F.explode(F.split(F.coalesce("html", F.lit("")), "<")).alias("piece")).filter(F.col("piece").rlike("[0-9]"))
    k = pieces.groupBy(tx.number_masked_key(F.col("piece")).alias("masked")).agg(F.count("*").alias("pieces"), F.countDistinct("piece").alias("texts"))
    return k.filter("texts > 1")


@query(" UNION ALL ".join(f"SELECT {n} AS n, count(*) AS pairs FROM ({near_sql(f'{LENGTH_OK} AND {SHARE_OK}', n)})" for n in (30, 40, 50, 60)))
def w13_vector_sizes(spark, sf):
    sig = signed(spark, sf)[0]
    cut = lambda n: near.pairs(sig.withColumn("vec", F.slice("vec", 1, n)), n=n).agg(F.count("*").alias("pairs")).select(F.lit(n).alias("n"), "pairs")
    return reduce(lambda a, b: a.unionByName(b), [cut(n) for n in (30, 40, 50, 60)])


@query(f"WITH {TOK} SELECT DISTINCT x.doc_id FROM tok x JOIN tok y ON x.doc_id = y.doc_id AND y.pos = x.pos + 1 WHERE x.term = 'of' AND y.term = 'the'")
def w15_phrase(spark, sf):
    return search.boolean(docs_of(spark, sf), ("phrase", "of", "the"))


@query(f"WITH {TOK} SELECT doc_id FROM toks WHERE list_contains(t, 'the') AND list_contains(t, 'with')")
def w15_and(spark, sf):
    return search.boolean(docs_of(spark, sf), ("and", ("word", "the"), ("word", "with")))


@query(f"WITH {TOK} SELECT DISTINCT doc_id FROM tok WHERE starts_with(term, 'ther')")
def w15_prefix(spark, sf):
    return search.boolean(docs_of(spark, sf), ("prefix", "ther"))


@query(f"WITH {TOK} SELECT DISTINCT x.doc_id FROM tok x JOIN tok y ON x.doc_id = y.doc_id AND abs(y.pos - x.pos) <= 3 AND x.pos <> y.pos WHERE x.term = 'the' AND y.term = 'with'")
def w15_within3(spark, sf):
    return search.boolean(docs_of(spark, sf), ("near", "the", "with", 3))


@query(f"WITH {TOK} SELECT DISTINCT doc_id FROM tok WHERE term = 'with' AND DATE '2002-08-01' + (doc_id % 92)::INT >= DATE '2002-09-15'")
def w15_date_after(spark, sf):
    docs = docs_of(spark, sf)
    return search.boolean(docs, ("and", ("word", "with"), ("after", near.stand_in_date(F.col("doc_id")), "2002-09-15")))


@query(f"WITH {TOK}, {tab()}, {vec()}, {lists_sql(100)} SELECT query_id, rank, doc_id FROM res WHERE query_id >= 1000")
def w15_natural(spark, sf):
    sig, docs, t, ws = signed(spark, sf)
    return lists(spark, sf, docs, t, ws, 100).filter("query_id >= 1000").select("query_id", "rank", "doc_id")


@query(f"WITH {FOUR}, n AS (SELECT count(*) AS n FROM all_texts), l AS (SELECT term, count(DISTINCT k) AS df FROM four WHERE {KEEPS['alpha']} GROUP BY term HAVING count(DISTINCT k) >= 5) SELECT term, df::BIGINT AS df, round(ln((n + 0.5) / df) / ln(n + 1.0), 6) AS idf FROM l, n")
def w16_meta_collection(spark, sf):
    dbs = four_databases(spark, sf)
    n = sum(d.count() for d in dbs)
    return rarity.build_table(rarity.merge_listings(*[rarity.term_listing(d) for d in dbs]), n).select("term", "df", F.round("idf", 6).alias("idf"))


def churn_sql() -> str:
    parts = [TOK, "tok_first AS (SELECT * FROM tok WHERE doc_id % 1000 < 848)"]
    for n, limit in LIMITS.items():
        parts += [tab(name=f"t_{n}", where=f"doc_id % 1000 < {limit}"), tops(tab=f"t_{n}", end=f"_{n}", tok="tok_first"), key_of(f"_{n}")]
    rows = [f"SELECT '{p}' AS policy, '{n}' AS snapshot, count(*) AS signed, count(*) FILTER (WHERE x.key IS DISTINCT FROM y.key) AS changed FROM ky_aug x LEFT JOIN ky_{used} y USING (doc_id)" for p in ("frozen", "every_k", "always") for n, used in zip(LIMITS, POLICIES[p])]
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(rows)


@query(churn_sql())
def w17_policy_churn(spark, sf):
    """(policy, snapshot, signed, changed): six-term keys of the first snapshot that change against August under each policy."""
    docs = docs_of(spark, sf)
    ws = Workspace(spark, "churn")
    snaps = [(s, docs.filter(drift.member(s))) for s in drift.SNAPSHOTS]
    first = docs.filter(drift.member("aug"))
    built, out = {}, []
    for p in ("frozen", "every_k", "always"):
        for s, t in rarity.policy(p, snaps).items():
            used = POLICIES[p][list(drift.SNAPSHOTS).index(s)]
            if used not in built:
                built[used] = ws.keep(exact.signature(first, t), f"sig_{used}")
            x, y = built["aug"], built[used].select("doc_id", F.col("key").alias("now"))
            out.append(x.join(y, "doc_id").filter("key is not null").agg(F.count("*").alias("signed"), F.count_if(~F.col("key").eqNullSafe(F.col("now"))).alias("changed")).select(F.lit(p).alias("policy"), F.lit(s).alias("snapshot"), "signed", "changed"))
    return reduce(lambda a, b: a.unionByName(b), out)
