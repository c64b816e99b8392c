"""Registered queries for the mining methods, each with the SQL that defines its rows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import bounds, corpus, frequent, measures, ngrams, phrases, subset, workloads
from .functions.udtf import merged_top
from .functions.udtf import register as register_udtf
from .indexes import lists, shared
from .params import MineParams
from .sources.readers import page_parts
from .topk import grow, scans

P = MineParams()
Query = Callable[[SparkSession, str], DataFrame]

# --- SQL that several queries share ---------------------------------------------------------------------------------
TOKENS = r"regexp_extract_all(lower({0}), '[\p{{L}}\p{{N}}]+')"
TITLE = "regexp_extract(html, '<title>([^<]*)</title>', 1)"
SOURCES = {
    "documents": f"SELECT doc_id, {TOKENS.format('text')} AS t FROM documents",
    "benchmark": f"SELECT item_id AS doc_id, {TOKENS.format('text')} AS t FROM benchmark",
    "turns": f"SELECT conv_id * 10000 + turn AS doc_id, {TOKENS.format('text')} AS t FROM conversations",
    "titles": f"SELECT page_id AS doc_id, {TOKENS.format(TITLE)} AS t FROM pages",
    "events": "SELECT user_id AS doc_id, list(event_type ORDER BY ts, event_id) AS t FROM events GROUP BY user_id",
    "parts": f"SELECT p_partkey AS doc_id, {TOKENS.format('p_name')} AS t FROM part",
}


def sql(source: str, last: str, longest: int = 6, least: int = 5, more: str = "") -> str:
    """runs (every run in every place), grams (once a document), dict (frequent phrases), then what the query adds."""
    return f"""WITH tok AS ({SOURCES[source]}),
places AS (SELECT doc_id, t, unnest(range(1, len(t) + 1)) AS i FROM tok),
lengths AS (SELECT unnest(range(1, {longest + 1})) AS l),
runs AS (SELECT doc_id, i AS pos, l AS len, array_to_string(list_slice(t, i, i + l - 1), ' ') AS phrase FROM places, lengths WHERE i + l - 1 <= len(t)),
grams AS (SELECT DISTINCT doc_id, len, phrase FROM runs),
dict AS (SELECT phrase, len, count(*) AS sup_global FROM grams GROUP BY phrase, len HAVING count(*) >= {least}){more}
{last}"""


def top_sql(source: str, ids: str, k: int = 10, least: int = 5, first: int = 1) -> str:
    return sql(source, f"""SELECT CAST(row_number() OVER (ORDER BY conf DESC, sup_local DESC, phrase) AS INTEGER) AS rank, phrase, CAST(len AS INTEGER) AS len, sup_local, sup_global, conf FROM
(SELECT phrase, len, sup_local, sup_global, sup_local / sup_global AS conf FROM (SELECT phrase, len, count(*) AS sup_local FROM grams WHERE doc_id IN ({ids}) AND len >= {first} GROUP BY phrase, len HAVING count(*) >= {least}) JOIN dict USING (phrase, len)
ORDER BY conf DESC, sup_local DESC, phrase LIMIT {k})""", least=least)  # fmt: skip


PREMAX = """,
longest AS (SELECT doc_id, pos, arg_max(phrase, len) AS phrase, max(len) AS len FROM runs WHERE phrase IN (SELECT phrase FROM dict) GROUP BY doc_id, pos),
firsts AS (SELECT doc_id, phrase, len, min(pos) AS pos FROM longest GROUP BY doc_id, phrase, len),
premax AS (SELECT doc_id, pos, phrase, len FROM (SELECT *, lead(phrase) OVER (PARTITION BY doc_id ORDER BY phrase) AS nxt FROM firsts) WHERE nxt IS NULL OR NOT starts_with(nxt, phrase || ' '))"""
GRAPH = PREMAX + """,
split AS (SELECT doc_id, pos, len, string_split(phrase, ' ') AS w FROM premax),
cover AS (SELECT doc_id, pos, k - 1 AS k, pos + k - 1 AS pt, w[k] AS item FROM (SELECT *, unnest(range(1, len + 1)) AS k FROM split)),
roots AS (SELECT doc_id, item, min(pt) AS root FROM cover GROUP BY doc_id, item),
bits AS (SELECT doc_id, pt, item, 1 << k AS b FROM cover WHERE k > 0 UNION ALL SELECT DISTINCT c.doc_id, r.root, c.item, 1 FROM cover c JOIN roots r ON c.doc_id = r.doc_id AND c.item = r.item WHERE c.k = 0),
nodes AS (SELECT doc_id, pt AS pos, item, CAST(bit_or(CAST(b AS INTEGER)) AS INTEGER) AS lens FROM bits GROUP BY doc_id, pt, item),
links AS (SELECT DISTINCT c.doc_id, r.root AS src, c.pos + 1 AS dst FROM cover c JOIN roots r ON c.doc_id = r.doc_id AND c.item = r.item JOIN premax p ON p.doc_id = c.doc_id AND p.pos = c.pos WHERE c.k = 0 AND p.len > 1 AND c.pos <> r.root)"""
MDS = """,
pre AS (SELECT phrase, sup_global, unnest(range(1, len + 1)) AS n FROM dict),
mds AS (SELECT array_to_string(list_slice(string_split(phrase, ' '), 1, n), ' ') AS phrase, min(sup_global) AS mds FROM pre GROUP BY 1)"""

TOXIC = "SELECT doc_id FROM labels WHERE toxic = 1"
found: dict[str, tuple[Query, str | None]] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        found[name] = (f, oracle)
        return f

    return keep


# --- top-k: every method against one SQL ----------------------------------------------------------------------------
NAMES = {"brute": "topk_brute", "forward_es": "topk_forward_es", **{m: f"topk_{m}" for m in workloads.METHODS if m not in ("brute", "forward_es")}}
for _method, _name in NAMES.items():
    found[_name] = (lambda s, d, m=_method: workloads.top_k(workloads.offline(s, d), workloads.toxic(s, d), m), top_sql("documents", TOXIC))


#: The worked example's shortest length.
PAIRS = replace(P, min_len=2)
for _method, _name in NAMES.items():
    if _method not in ("grow_np", "grow_stop", "grow_prune", "forward"):
        found[f"{_name}_from2"] = (lambda s, d, m=_method: workloads.top_k(workloads.offline(s, d, "documents", PAIRS), workloads.toxic(s, d), m, PAIRS), top_sql("documents", TOXIC, first=2))


@query("topk_grow_any")
def topk_grow_any(s: SparkSession, d: str) -> DataFrame:
    """Ties with the k-th may be left out: the confidences are the exact ones, the phrases need not be."""
    return workloads.top_k(workloads.offline(s, d), workloads.toxic(s, d), "grow_forest", replace(P, ties="any"))


def _subset_query(name: str, where: str, table: str = "documents") -> None:
    found[name] = (lambda s, d: workloads.top_k(workloads.offline(s, d), subset.by_predicate(corpus.read(s, d, table), where), "grow_forest"), top_sql("documents", f"SELECT doc_id FROM {table} WHERE {where}"))


_subset_query("topk_by_lang", "lang = 'fr'")
_subset_query("topk_source", "source = 'src0'")
_subset_query("topk_quality", "quality = 0", "labels")


@query("topk_by_phrase", top_sql("documents", "SELECT doc_id FROM tok WHERE contains(' ' || array_to_string(t, ' ') || ' ', ' of the ')"))
def topk_by_phrase(s: SparkSession, d: str) -> DataFrame:
    at = workloads.offline(s, d)
    return workloads.top_k(at, subset.by_phrase(at.corpus, "of the"), "grow_graph")


@query("topk_events_error", top_sql("events", "SELECT user_id FROM events WHERE event_type = 'error'"))
def topk_events_error(s: SparkSession, d: str) -> DataFrame:
    at = workloads.offline(s, d, "events")
    return workloads.top_k(at, subset.by_predicate(corpus.read(s, d, "events"), "event_type = 'error'", "user_id"), "grow_bands")


HOST = r"regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)"


@query("topk_by_host", top_sql("titles", f"SELECT page_id FROM pages WHERE {HOST} = (SELECT min(h) FROM (SELECT {HOST} AS h FROM pages))"))
def topk_by_host(s: SparkSession, d: str) -> DataFrame:
    pages = page_parts(corpus.read(s, d, "pages")).select("page_id", "host")
    return workloads.top_k(workloads.offline(s, d, "titles"), subset.by_predicate(pages.join(pages.agg(F.min("host").alias("host")), "host"), "true", "page_id"), "grow_forest")


@query("topk_by_priority", top_sql("parts", "SELECT l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderpriority = '1-URGENT'"))
def topk_by_priority(s: SparkSession, d: str) -> DataFrame:
    """Part names in urgent orders: a subset chosen through joins."""
    rows = corpus.read(s, d, "lineitem").select("l_orderkey", "l_partkey").join(corpus.read(s, d, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey", "left_semi")
    return workloads.top_k(workloads.offline(s, d, "parts"), subset.by_predicate(rows, "true", "l_partkey"), "grow_graph")


@query("sql_topk", top_sql("turns", "SELECT conv_id * 10000 + turn FROM conversations WHERE role = 'user'"))
def sql_topk(s: SparkSession, d: str) -> DataFrame:
    """The same in SQL over the index tables, with a parameter and a SQL function."""
    register_udtf(s)
    at = workloads.offline(s, d, "turns")
    docs = corpus.read(s, d, "conversations").where("role = 'user'").select((F.col("conv_id") * 10000 + F.col("turn")).alias("doc_id")).distinct()
    return s.sql(
        """SELECT CAST(row_number() OVER (ORDER BY conf DESC, sup_local DESC, phrase) AS INT) AS rank, * FROM (
        SELECT phrase, len, sup_local, sup_global, phrase_conf(sup_local, sup_global) AS conf FROM (SELECT pid, count(*) AS sup_local FROM {postings} LEFT SEMI JOIN {docs} USING (doc_id) GROUP BY pid HAVING count(*) >= :least) JOIN {phrases} USING (pid)
        ORDER BY conf DESC, sup_local DESC, phrase LIMIT 10)""",
        args={"least": P.min_sup_local}, postings=at.postings, docs=docs, phrases=at.phrases,
    )


@query("udtf_topk", sql("turns", """SELECT grp, CAST(rank AS INTEGER) AS rank, phrase, conf FROM (SELECT *, row_number() OVER (PARTITION BY grp ORDER BY conf DESC, sup_local DESC, phrase) AS rank FROM
(SELECT role AS grp, g.phrase, count(*) AS sup_local, count(*) / any_value(d.sup_global) AS conf FROM grams g JOIN (SELECT DISTINCT conv_id * 10000 + turn AS doc_id, role FROM conversations) r ON r.doc_id = g.doc_id JOIN dict d ON d.phrase = g.phrase GROUP BY role, g.phrase HAVING count(*) >= 5)) WHERE rank <= 3"""))
def udtf_topk(s: SparkSession, d: str) -> DataFrame:
    """A table function over groups of supports; it keeps k rows a group, however many come."""
    register_udtf(s)
    at = workloads.offline(s, d, "turns")
    roles = corpus.read(s, d, "conversations").select((F.col("conv_id") * 10000 + F.col("turn")).alias("doc_id"), F.col("role").alias("grp")).distinct()
    rows = at.doc_phrases.join(roles, "doc_id").groupBy("grp", "phrase", "sup_global").agg(F.count("*").alias("sup_local")).where("sup_local >= 5")
    return s.sql("SELECT grp, rank, phrase, conf FROM topk_phrases(3, TABLE(SELECT grp, phrase, sup_local, sup_global FROM {rows}) PARTITION BY grp)", rows=rows)


@query("udtf_decode", sql("turns", "SELECT doc_id, count(*) AS n, CAST(sum(len) AS BIGINT) AS items FROM grams JOIN dict USING (phrase, len) GROUP BY doc_id"))
def udtf_decode(s: SparkSession, d: str) -> DataFrame:
    """Phrases read back from packed bytes inside SQL."""
    register_udtf(s)
    return s.sql("SELECT doc_id, count(*) AS n, sum(p.len) AS items FROM {index}, LATERAL decode_index(graph, 'graph') p GROUP BY doc_id", index=workloads.offline(s, d, "turns").part("graph").select("doc_id", "graph"))


@query("udaf_topk_merge", sql("turns", """SELECT len, string_agg(phrase, ',' ORDER BY sup_global DESC, phrase) AS best FROM (SELECT CAST(len AS INTEGER) AS len, phrase, sup_global, row_number() OVER (PARTITION BY len ORDER BY sup_global DESC, phrase) AS r FROM dict) WHERE r <= 5 GROUP BY len"""))
def udaf_topk_merge(s: SparkSession, d: str) -> DataFrame:
    """Top five a length from partial top fives: a grouped-aggregate function merges at most five rows of each of 16 shares."""
    rows = workloads.offline(s, d, "turns").phrases.select("len", "phrase", "sup_global").withColumn("share", F.pmod(F.xxhash64("phrase"), F.lit(16)))
    w = Window.partitionBy("len", "share").orderBy(F.desc("sup_global"), "phrase")
    part = rows.withColumn("r", F.row_number().over(w)).where("r <= 5")
    return part.groupBy("len").agg(merged_top(F.col("phrase"), F.col("sup_global")).alias("best"))


@query("topk_frequency", sql("documents", f"SELECT CAST(row_number() OVER (ORDER BY sup_local DESC, phrase) AS INTEGER) AS rank, phrase, CAST(len AS INTEGER) AS len, sup_local FROM (SELECT phrase, len, count(*) AS sup_local FROM grams WHERE doc_id IN ({TOXIC}) GROUP BY phrase, len HAVING count(*) >= 5 ORDER BY sup_local DESC, phrase LIMIT 10)"))
def topk_frequency(s: SparkSession, d: str) -> DataFrame:
    return scans.by_frequency(corpus.documents(s, d), workloads.toxic(s, d))


@query("topk_per_role", sql("turns", """SELECT grp, CAST(rank AS INTEGER) AS rank, phrase, CAST(len AS INTEGER) AS len, sup_local, sup_global, conf FROM (SELECT *, row_number() OVER (PARTITION BY grp ORDER BY conf DESC, sup_local DESC, phrase) AS rank FROM
(SELECT role AS grp, g.phrase, g.len, count(*) AS sup_local, any_value(a.sup_global) AS sup_global, count(*) / any_value(a.sup_global) AS conf FROM grams g JOIN (SELECT DISTINCT conv_id * 10000 + turn AS doc_id, role FROM conversations) r ON r.doc_id = g.doc_id
JOIN (SELECT phrase, count(*) AS sup_global FROM grams GROUP BY phrase) a ON a.phrase = g.phrase GROUP BY role, g.phrase, g.len HAVING count(*) >= 5)) WHERE rank <= 10"""))
def topk_per_role(s: SparkSession, d: str) -> DataFrame:
    roles = corpus.read(s, d, "conversations").select((F.col("conv_id") * 10000 + F.col("turn")).alias("doc_id"), F.col("role").alias("grp"))
    return scans.grouped(corpus.turns(s, d), roles)


@query("topk_json", "SELECT to_json(a) AS answer FROM (" + top_sql("documents", TOXIC).replace("AS rank, phrase, CAST(len AS INTEGER) AS len, sup_local, sup_global, conf FROM", "AS rank, phrase, sup_local, sup_global FROM") + ") a")
def topk_json(s: SparkSession, d: str) -> DataFrame:
    return scans.brute_force(corpus.documents(s, d), workloads.toxic(s, d)).select(F.to_json(F.struct("rank", "phrase", "sup_local", "sup_global")).alias("answer"))


# --- offline: dictionaries, bounds and indexes ------------------------------------------------------------------------
DICT = "SELECT phrase, CAST(len AS INTEGER) AS len, sup_global FROM dict"


@query("frequent_phrases", sql("documents", DICT))
def frequent_phrases(s: SparkSession, d: str) -> DataFrame:
    return workloads.offline(s, d).phrases.select("phrase", "len", "sup_global")


for _strategy in ("expand", "levelwise", "growth", "plain"):
    found[f"frequent_phrases_{_strategy}"] = (lambda s, d, x=_strategy: frequent.mine_corpus(corpus.texts(s, d), P, x), sql("documents", DICT))


@query("frequent_gapped")
def frequent_gapped(s: SparkSession, d: str) -> DataFrame:
    return frequent.gapped_then_filter(corpus.benchmark(s, d))


@query("missed_patterns")
def missed_patterns(s: SparkSession, d: str) -> DataFrame:
    """How many of the frequent phrases the two earlier miners find, on three corpora."""
    out = None
    for name in ("benchmark", "parts", "turns"):
        c = workloads.CORPORA[name](s, d)
        every = workloads.offline(s, d, name).phrases.select("phrase")
        miners = {"first_match": frequent.first_match_growth} | ({"gapped": frequent.gapped_then_filter} if name != "turns" else {})
        for miner, run in miners.items():
            hit = run(c, P).select("phrase", F.lit(1).alias("hit"))
            row = every.join(hit, "phrase", "left").agg(F.lit(name).alias("corpus"), F.lit(miner).alias("miner"), F.count("*").alias("n_exact"), F.count("hit").alias("n_found"), (F.count("hit") / F.greatest(F.count("*"), F.lit(1))).alias("recall"))
            out = row if out is None else out.unionAll(row)
    return out


@query("window_split", "WITH tok AS (" + SOURCES["benchmark"] + ") SELECT doc_id, pos, array_to_string(list_slice(t, pos, pos + 5), ' ') AS \"window\" FROM (SELECT doc_id, t, CAST(unnest(range(1, len(t) + 1)) AS INTEGER) AS pos FROM tok)")
def window_split(s: SparkSession, d: str) -> DataFrame:
    return ngrams.windows(corpus.benchmark(s, d))


@query("min_desc_support", sql("documents", "SELECT d.phrase, CAST(d.len AS INTEGER) AS len, sup_global, mds FROM dict d LEFT JOIN mds USING (phrase)", more=MDS))
def min_desc_support(s: SparkSession, d: str) -> DataFrame:
    return workloads.offline(s, d).phrases.select("phrase", "len", "sup_global", "mds")


@query("bounds_check", sql("turns", f"""SELECT count(*) AS n, count(*) FILTER (WHERE sup_local / sup_global > least(1.0, sup_local / mds)) AS above_subtree, count(*) FILTER (WHERE least(1.0, sup_local / mds) > least(1.0, n_sub / imds)) AS above_item, count(*) FILTER (WHERE sup_local / sup_global > least(1.0, n_sub / sup_global)) AS above_forward FROM
(SELECT g.phrase, any_value(dict.sup_global) AS sup_global, any_value(m.mds) AS mds, any_value(i.mds) AS imds, count(*) AS sup_local FROM grams g JOIN dict ON dict.phrase = g.phrase JOIN mds m ON m.phrase = g.phrase JOIN mds i ON i.phrase = split_part(g.phrase, ' ', 1) WHERE g.doc_id IN (SELECT conv_id * 10000 + turn FROM conversations WHERE role = 'user') GROUP BY g.phrase), (SELECT count(DISTINCT conv_id * 10000 + turn) AS n_sub FROM conversations WHERE role = 'user')""", more=MDS))
def bounds_check(s: SparkSession, d: str) -> DataFrame:
    """How many phrases lie above a bound: none may."""
    at = workloads.offline(s, d, "turns")
    docs = subset.by_predicate(corpus.read(s, d, "conversations").withColumn("doc_id", F.col("conv_id") * 10000 + F.col("turn")), "role = 'user'")
    known = at.phrases.select("phrase", "sup_global", "mds")
    heads = known.where(~F.contains("phrase", F.lit(" "))).select(F.col("phrase").alias("head"), F.col("mds").alias("imds"))
    local = at.doc_phrases.join(docs, "doc_id", "left_semi").groupBy("phrase").agg(F.count("*").alias("sup_local")).join(known, "phrase")
    rows = local.withColumn("head", F.substring_index("phrase", " ", 1)).join(heads, "head").crossJoin(F.broadcast(docs.agg(F.count("*").alias("n_sub"))))
    conf, below, item, ahead = measures.confidence(F.col("sup_local"), F.col("sup_global")), bounds.subtree_ub(F.col("sup_local"), F.col("mds")), bounds.item_ub(F.col("n_sub"), F.col("imds")), bounds.forward_ub(F.col("n_sub"), F.col("sup_global"))
    return rows.agg(F.count("*").alias("n"), F.count_if(conf > below).alias("above_subtree"), F.count_if(below > item).alias("above_item"), F.count_if(conf > ahead).alias("above_forward"))


@query("inverted_lists", sql("turns", "SELECT phrase, sup_global, string_agg(CAST(doc_id AS VARCHAR), ',' ORDER BY doc_id) AS doc_ids FROM grams JOIN dict USING (phrase, len) GROUP BY phrase, sup_global"))
def inverted_lists(s: SparkSession, d: str) -> DataFrame:
    return workloads.offline(s, d, "turns").inverted.select("phrase", "sup_global", F.concat_ws(",", F.col("doc_ids").cast("array<string>")).alias("doc_ids"))


@query("forward_lists", sql("documents", "SELECT doc_id, string_agg(CAST(sup_global AS VARCHAR) || ':' || phrase, ',' ORDER BY sup_global, phrase) AS entries FROM grams JOIN dict USING (phrase, len) GROUP BY doc_id"))
def forward_lists(s: SparkSession, d: str) -> DataFrame:
    at = workloads.offline(s, d)
    one = at.part("forward").select("doc_id", F.posexplode("forward")).select("doc_id", "pos", F.expr("col & 4294967295").alias("pid"), F.shiftright("col", 32).alias("sup"))
    named = one.join(at.phrases.select("pid", "phrase"), "pid").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", "sup", "phrase"))).alias("e"))
    return named.select("doc_id", F.concat_ws(",", F.transform("e", lambda x: F.concat_ws(":", x["sup"].cast("string"), x["phrase"]))).alias("entries"))


@query("forward_wide", sql("turns", "SELECT doc_id, string_agg(CAST(sup_global AS VARCHAR) || ':' || phrase, ',' ORDER BY sup_global, phrase) AS entries FROM grams JOIN dict USING (phrase, len) GROUP BY doc_id"))
def forward_wide(s: SparkSession, d: str) -> DataFrame:
    """The form for supports or numbers beyond 31 bits."""
    at = workloads.offline(s, d, "turns")
    one = lists.forward(at.doc_phrases, at.phrases).select("doc_id", F.posexplode("entries").alias("pos", "e")).select("doc_id", "pos", "e.sup_global", "e.pid")
    named = one.join(at.phrases.select("pid", "phrase"), "pid").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", "sup_global", "phrase"))).alias("e"))
    return named.select("doc_id", F.concat_ws(",", F.transform("e", lambda x: F.concat_ws(":", x["sup_global"].cast("string"), x["phrase"]))).alias("entries"))


@query("premax_delta", sql("turns", "SELECT doc_id, CAST(sum(len - lcp) AS BIGINT) AS items FROM (SELECT doc_id, len, coalesce((SELECT max(n) FROM range(1, 7) r(n) WHERE n <= len AND n <= before_len AND list_slice(w, 1, n) = list_slice(bw, 1, n)), 0) AS lcp FROM (SELECT doc_id, len, string_split(phrase, ' ') AS w, lag(string_split(phrase, ' ')) OVER (PARTITION BY doc_id ORDER BY phrase) AS bw, lag(len) OVER (PARTITION BY doc_id ORDER BY phrase) AS before_len FROM premax)) GROUP BY doc_id", more=PREMAX))
def premax_delta(s: SparkSession, d: str) -> DataFrame:
    """Items that the delta code stores, by DataFrame operations."""
    return lists.premax_rows(workloads.offline(s, d, "turns").prefix_maximal).groupBy("doc_id").agg(F.sum(F.col("len") - F.col("lcp")).alias("items"))


@query("trimmed_links", sql("documents", "SELECT doc_id, count(DISTINCT split_part(phrase, ' ', 1)) AS links FROM grams JOIN dict USING (phrase, len) WHERE len >= 2 GROUP BY doc_id"))
def trimmed_links(s: SparkSession, d: str) -> DataFrame:
    """Outside links that are left when those that begin nothing go; with lengths from 2 many do."""
    return shared.trimmed(workloads.offline(s, d, "documents", PAIRS).part("graph"), "graph").where("links > 0").select("doc_id", "links")


@query("forward_transposed", sql("turns", "SELECT doc_id, count(*) AS n FROM grams JOIN dict USING (phrase, len) GROUP BY doc_id"))
def forward_transposed(s: SparkSession, d: str) -> DataFrame:
    return lists.transposed(workloads.offline(s, d, "turns").inverted).select("doc_id", F.size("entries").cast("long").alias("n"))


@query("premax_phrases", sql("documents", "SELECT doc_id, CAST(pos AS INTEGER) AS pos, phrase, CAST(len AS INTEGER) AS len FROM premax", more=PREMAX))
def premax_phrases(s: SparkSession, d: str) -> DataFrame:
    return workloads.offline(s, d).prefix_maximal.select("doc_id", F.col("pos").cast("int").alias("pos"), "phrase", F.col("len").cast("int").alias("len"))


READBACK = sql("documents", "SELECT doc_id, phrase FROM grams JOIN dict USING (phrase, len)")


@query("premax_readback", READBACK)
def premax_readback(s: SparkSession, d: str) -> DataFrame:
    """Every prefix of the packed prefix-maximal lists, spelled with the items."""
    at = workloads.offline(s, d)
    return shared.decode(at.part("premax"), "premax", at.dictionary.items)


for _kind in ("forest", "graph"):
    found[f"{_kind}_readback"] = (lambda s, d, k=_kind: shared.decode(workloads.offline(s, d).part(k), k, workloads.offline(s, d).dictionary.items), READBACK)
    found[f"{_kind}_starting_with"] = (
        lambda s, d, k=_kind: shared.starting_with(workloads.offline(s, d).part(k), k, workloads.offline(s, d).dictionary.items, "of"),
        sql("documents", "SELECT doc_id, phrase FROM grams JOIN dict USING (phrase, len) WHERE phrase = 'of' OR starts_with(phrase, 'of ')"),
    )


@query("maximal_phrases", sql("turns", "SELECT a.doc_id, a.phrase, CAST(a.len AS INTEGER) AS len FROM premax a WHERE NOT EXISTS (SELECT 1 FROM premax b WHERE b.doc_id = a.doc_id AND b.phrase <> a.phrase AND contains(' ' || b.phrase || ' ', ' ' || a.phrase || ' '))", more=PREMAX))
def maximal_phrases(s: SparkSession, d: str) -> DataFrame:
    return phrases.maximal(workloads.offline(s, d, "turns").prefix_maximal)


@query("graph_nodes", sql("documents", "SELECT doc_id, CAST(pos AS INTEGER) AS pos, item, lens FROM nodes", more=GRAPH))
def graph_nodes(s: SparkSession, d: str) -> DataFrame:
    n, _, _ = shared.graph_tables(workloads.offline(s, d).prefix_maximal)
    return n.select("doc_id", F.col("pos").cast("int").alias("pos"), "item", F.col("lens").cast("int").alias("lens"))


@query("graph_nodes_kernel", sql("documents", "SELECT doc_id, CAST(count(*) AS BIGINT) AS nodes, CAST(sum(lens) AS BIGINT) AS bits FROM nodes GROUP BY doc_id", more=GRAPH))
def graph_nodes_kernel(s: SparkSession, d: str) -> DataFrame:
    """What the packed graphs hold, against the relational definition."""
    return shared.totals(workloads.offline(s, d).part("graph"), "graph").where("nodes > 0")


@query("graph_links", sql("documents", "SELECT doc_id, CAST(src AS INTEGER) AS src, CAST(dst AS INTEGER) AS dst FROM links", more=GRAPH))
def graph_links(s: SparkSession, d: str) -> DataFrame:
    _, links, _ = shared.graph_tables(workloads.offline(s, d).prefix_maximal)
    return links.select("doc_id", F.col("src").cast("int").alias("src"), F.col("dst").cast("int").alias("dst"))


@query("forest_nodes")
def forest_nodes(s: SparkSession, d: str) -> DataFrame:
    """The forest has no relational definition: which node a phrase goes on from depends on the order of insertion."""
    return shared.totals(workloads.offline(s, d).part("forest"), "forest")


@query("neighbor_delta_items", sql("documents", "SELECT doc_id, CAST(sum(greatest(0, pos + len - greatest(pos, coalesce(before, 0)))) AS BIGINT) AS items FROM (SELECT doc_id, pos, len, lag(pos + len) OVER (PARTITION BY doc_id ORDER BY pos) AS before FROM premax) GROUP BY doc_id", more=PREMAX))
def neighbor_delta_items(s: SparkSession, d: str) -> DataFrame:
    return lists.neighbor_delta_items(workloads.offline(s, d).prefix_maximal)


SIZES = """SELECT 'forward' AS method, CAST(8 * count(*) AS BIGINT) AS bytes FROM grams JOIN dict USING (phrase, len) UNION ALL SELECT 'inverted', CAST(4 * count(*) AS BIGINT) FROM grams JOIN dict USING (phrase, len)
UNION ALL SELECT 'forward_ids', CAST(4 * count(*) AS BIGINT) FROM grams JOIN dict USING (phrase, len) UNION ALL SELECT 'premax', CAST(4 * count(*) AS BIGINT) FROM grams JOIN dict USING (phrase, len)
UNION ALL SELECT 'premax_pointers', CAST((SELECT 4 * count(*) FROM grams JOIN dict USING (phrase, len)) + (SELECT 8 * count(*) FROM premax) AS BIGINT)
UNION ALL SELECT 'graph', CAST(4 * (SELECT count(*) FROM nodes) + 2 * (SELECT count(*) FROM links) + 2 * (SELECT count(*) FROM roots) AS BIGINT)"""


@query("index_bytes", sql("documents", SIZES, more=GRAPH))
def index_bytes(s: SparkSession, d: str) -> DataFrame:
    """Bytes of the lists by their account, of the packed ones as stored; with lengths from 1, prefix-maximal lists hold exactly one
    item for each distinct phrase of a document."""
    return workloads.offline(s, d).bytes().where("method <> 'forest'")


@query("forest_bytes")
def forest_bytes(s: SparkSession, d: str) -> DataFrame:
    return workloads.offline(s, d).bytes().where("method in ('forest', 'graph')")


@query("stored_bytes")
def stored_bytes(s: SparkSession, d: str) -> DataFrame:
    """Bytes beside the indexes proper: the dictionary, and packed forests and graphs with their headers."""
    at = workloads.offline(s, d)
    known = at.phrases.agg(F.lit("dictionary").alias("part"), F.sum(F.octet_length("phrase") + F.octet_length("key") + 40).alias("bytes"))
    return known.unionAll(at.index.agg(F.lit("forest with headers"), F.sum(F.octet_length("forest")))).unionAll(at.index.agg(F.lit("graph with headers"), F.sum(F.octet_length("graph"))))


@query("offline_seconds")
def offline_seconds(s: SparkSession, d: str) -> DataFrame:
    """Wall clock of mining, numbering, all indexes, postings and loading: apart from query time."""
    at = workloads.offline(s, d).load()
    return s.createDataFrame([(k, v) for k, v in at.seconds.items()], "step string, seconds double")


SUPPORTS = (5, 10, 20, 50, 100)


@query("index_bytes_by_minsup")
def index_bytes_by_minsup(s: SparkSession, d: str) -> DataFrame:
    return workloads.size_table(s, d, ("documents", "titles", "turns"), SUPPORTS)


@query("query_set", sql("documents", "SELECT CAST(grp AS INTEGER) AS grp, CAST(rank AS INTEGER) AS rank, phrase, sup_global FROM (SELECT length(CAST(sup_global AS VARCHAR)) AS grp, phrase, sup_global, row_number() OVER (PARTITION BY length(CAST(sup_global AS VARCHAR)) ORDER BY sup_global DESC, phrase) AS rank FROM dict WHERE sup_global >= 100) WHERE rank <= 10"))
def query_set(s: SparkSession, d: str) -> DataFrame:
    return workloads.query_set(workloads.offline(s, d).phrases)


for _name, _source in (("profile_documents", "documents"), ("profile_titles", "titles"), ("profile_events", "events"), ("profile_turns", "turns")):
    found[_name] = (
        lambda s, d, x=_source: corpus.profile(workloads.CORPORA[x](s, d)),
        f"WITH tok AS (SELECT * FROM ({SOURCES[_source]}) WHERE len(t) > 0) SELECT count(*) AS n_docs, (SELECT count(DISTINCT w) FROM (SELECT unnest(t) AS w FROM tok)) AS n_words, CAST(max(len(t)) AS INTEGER) AS max_len, avg(len(t)) AS avg_len, avg(len(list_distinct(t))) AS avg_words FROM tok",
    )


# --- experiments (seconds differ from run to run, so rows only) --------------------------------------------------------
SWEPT = ("forward_es", "premax", "grow_forest")
BY_SIZE = [("subset", n, P, n) for n in (50, 100, 200, 500, 1000, 2000, 5000)]
BY_K = [("k", k, replace(P, k=k), None) for k in (1, 5, 10, 20, 50, 100, 200)]
BY_SUPPORT = [("min_sup", m, replace(P, min_sup_global=m, min_sup_local=m), 200) for m in SUPPORTS]


def swept(s: SparkSession, d: str, settings: list, methods: tuple[str, ...] = SWEPT) -> DataFrame:
    return workloads.sweep(workloads.offline(s, d), settings, methods).unionAll(workloads.sweep(workloads.offline(s, d, "titles"), settings, methods))


@query("topk_sweep_dsize")
def topk_sweep_dsize(s: SparkSession, d: str) -> DataFrame:
    return swept(s, d, BY_SIZE)


@query("topk_sweep_k")
def topk_sweep_k(s: SparkSession, d: str) -> DataFrame:
    return swept(s, d, BY_K)


@query("topk_sweep_minsup")
def topk_sweep_minsup(s: SparkSession, d: str) -> DataFrame:
    return swept(s, d, BY_SUPPORT)


@query("bytes_read_sweep")
def bytes_read_sweep(s: SparkSession, d: str) -> DataFrame:
    settings, methods = BY_SIZE + BY_K + BY_SUPPORT, ("forward", "forward_es", "premax", "grow_np", "grow_forest", "grow_graph")
    return workloads.read_sweep(workloads.offline(s, d), settings, methods).unionAll(workloads.read_sweep(workloads.offline(s, d, "titles"), settings, methods))


@query("bytes_read_toxic", sql("documents", f"""SELECT 'forward' AS method, CAST(8 * count(*) AS BIGINT) AS bytes FROM grams JOIN dict USING (phrase, len) WHERE doc_id IN ({TOXIC})
UNION ALL SELECT 'premax', CAST(4 * count(*) AS BIGINT) FROM grams JOIN dict USING (phrase, len) WHERE doc_id IN ({TOXIC}) UNION ALL SELECT 'inverted', CAST(4 * count(*) AS BIGINT) FROM grams JOIN dict USING (phrase, len)"""))
def bytes_read_toxic(s: SparkSession, d: str) -> DataFrame:
    """What the methods that cannot stop read for one subset."""
    rows = []
    for method in ("forward", "premax", "inverted"):
        stats = workloads.RunStats()
        workloads.top_k(workloads.offline(s, d), workloads.toxic(s, d), method, stats=stats)
        rows.append((method, stats.bytes_read))
    return s.createDataFrame(rows, "method string, bytes long")


@query("growth_counters")
def growth_counters(s: SparkSession, d: str) -> DataFrame:
    """What growth reads, grows and cuts with each of its two cuts on and off."""
    rows = []
    for method in ("grow_forest", "grow_graph", "grow_stop", "grow_prune", "grow_np", "forward_es"):
        x = workloads.RunStats()
        workloads.top_k(workloads.offline(s, d), workloads.toxic(s, d), method, stats=x)
        rows.append((method, x.bytes_read, x.items, x.grown, x.pruned, x.bands, x.levels))
    return s.createDataFrame(rows, "method string, bytes_read long, items long, grown long, pruned long, bands long, levels long")


@query("visit_order", sql("documents", "SELECT CAST(row_number() OVER (ORDER BY phrase) - 1 AS BIGINT) AS place, phrase FROM dict"))
def visit_order(s: SparkSession, d: str) -> DataFrame:
    return grow.visit_order(workloads.offline(s, d).phrases)


@query("item_dictionary", sql("documents", "SELECT CAST(row_number() OVER (ORDER BY mds, d.phrase) - 1 AS BIGINT) AS item, d.phrase AS token, sup_global AS df, mds FROM dict d JOIN mds USING (phrase) WHERE len = 1", more=MDS))
def item_dictionary(s: SparkSession, d: str) -> DataFrame:
    return workloads.offline(s, d).dictionary.items


@query("inverted_approx_recall")
def inverted_approx_recall(s: SparkSession, d: str) -> DataFrame:
    at, docs = workloads.offline(s, d), workloads.toxic(s, d)
    return measures.agreement(*scans.inverted_both(at.postings, at.phrases, docs, 0.5))


@query("sweep_answers", sql("documents", """SELECT k AS value, CAST(sum(least(k, n)) AS INTEGER) AS answers FROM (SELECT unnest([1, 5, 10, 20, 50, 100, 200]) AS k), (SELECT any_value(sup) AS sup, count(*) AS n FROM
(SELECT q.phrase AS q, any_value(q.sup_global) AS sup, g.phrase FROM (SELECT phrase, sup_global FROM (SELECT phrase, sup_global, row_number() OVER (PARTITION BY length(CAST(sup_global AS VARCHAR)) ORDER BY sup_global DESC, phrase) AS r FROM dict WHERE sup_global >= 100) WHERE r <= 10) q
JOIN grams h ON h.phrase = q.phrase JOIN grams g ON g.doc_id = h.doc_id GROUP BY q.phrase, g.phrase HAVING count(*) >= 5) GROUP BY q) WHERE sup > k GROUP BY k"""))
def sweep_answers(s: SparkSession, d: str) -> DataFrame:
    """How many answers the queries of the k sweep have: as many as there are, up to k."""
    return workloads.read_sweep(workloads.offline(s, d), BY_K, ("grow_graph",)).where("queries > 0").select("value", "answers")


@query("lift_quality", "SELECT rank, phrase, conf * n_docs / n_sub AS lift FROM (" + top_sql("documents", "SELECT doc_id FROM labels WHERE quality = 0") + "), (SELECT count(*) AS n_docs FROM documents), (SELECT count(DISTINCT doc_id) AS n_sub FROM labels WHERE quality = 0)")
def lift_quality(s: SparkSession, d: str) -> DataFrame:
    at, docs = workloads.offline(s, d), subset.by_predicate(corpus.read(s, d, "labels"), "quality = 0")
    n, m = corpus.read(s, d, "documents").count(), docs.count()
    return workloads.top_k(at, docs, "grow_forest").select("rank", "phrase", measures.lift(F.col("conf"), n, m).alias("lift"))
