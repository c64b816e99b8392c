"""Registered queries for the operators around the methods: scans, predicates, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window, WindowSpec
from pyspark.sql import functions as F

from . import corpus, subset
from .corpus import read
from .functions.udtf import register as register_udtf
from .sources.readers import page_parts, schema_of
from .streaming import ingest

Query = Callable[[SparkSession, str], DataFrame]
found: dict[str, tuple[Query, str | None]] = {}
TOK = r"(SELECT doc_id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS t FROM documents)"


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        found[name] = (f, oracle)
        return f

    return keep


def simple(name: str, build: Query, oracle: str | None) -> None:
    found[name] = (build, oracle)


@query("scan_documents", "SELECT doc_id, lang, source, n_chars FROM documents")
def scan_documents(s: SparkSession, d: str) -> DataFrame:
    return s.read.schema(schema_of("documents")).parquet(f"{d}/documents.parquet").select("doc_id", "lang", "source", "n_chars")


simple("page_titles", lambda s, d: page_parts(read(s, d, "pages")).select("page_id", "title"), "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")
simple("page_hosts", lambda s, d: page_parts(read(s, d, "pages")).groupBy("host").agg(F.count("*").alias("n")), "SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
simple("project_docs", lambda s, d: read(s, d, "documents").select("doc_id", F.upper("lang").alias("language"), (F.col("n_chars") * 2).alias("twice"), F.col("n_chars").cast("double").alias("chars")), "SELECT doc_id, upper(lang) AS language, n_chars * 2 AS twice, CAST(n_chars AS DOUBLE) AS chars FROM documents")
simple("filter_docs", lambda s, d: read(s, d, "documents").where((F.col("lang").isin("en", "fr") & F.col("n_chars").between(500, 5000) & ~F.col("source").like("src1%")) | F.col("text").rlike("MIT License")).select("doc_id"), "SELECT doc_id FROM documents WHERE (lang IN ('en', 'fr') AND n_chars BETWEEN 500 AND 5000 AND source NOT LIKE 'src1%') OR regexp_matches(text, 'MIT License')")
simple("docs_with_phrase", lambda s, d: subset.by_phrase(corpus.documents(s, d), "of the"), f"SELECT doc_id FROM {TOK} WHERE contains(' ' || array_to_string(t, ' ') || ' ', ' of the ')")
simple("docs_with_all_terms", lambda s, d: subset.by_terms(corpus.documents(s, d), ["of", "the", "and"]), f"SELECT doc_id FROM {TOK} WHERE list_contains(t, 'of') AND list_contains(t, 'the') AND list_contains(t, 'and')")
simple("docs_with_any_term", lambda s, d: subset.by_terms(corpus.documents(s, d), ["clown", "trash"], every=False), f"SELECT doc_id FROM {TOK} WHERE list_contains(t, 'clown') OR list_contains(t, 'trash')")
simple("first_n_docs", lambda s, d: subset.first_n(subset.by_predicate(read(s, d, "documents"), "lang = 'en'"), 100), "SELECT doc_id FROM documents WHERE lang = 'en' ORDER BY doc_id LIMIT 100")

# --- joins
simple("join_dict", lambda s, d: read(s, d, "supplier").join(F.broadcast(read(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name"), "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
simple("join_docs_labels", lambda s, d: read(s, d, "documents").select("doc_id", "lang").hint("merge").join(read(s, d, "labels"), "doc_id"), "SELECT doc_id, lang, quality, toxic FROM documents JOIN labels USING (doc_id)")
simple("join_shuffle_hash", lambda s, d: read(s, d, "orders").select("o_orderkey", "o_custkey").join(read(s, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_name").hint("shuffle_hash"), "o_custkey").select("o_orderkey", "c_name"), "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey")
simple("semi_labeled", lambda s, d: read(s, d, "documents").select("doc_id", "source").join(read(s, d, "labels"), "doc_id", "left_semi"), "SELECT doc_id, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
simple("anti_labeled", lambda s, d: read(s, d, "documents").select("doc_id", "source").join(read(s, d, "labels"), "doc_id", "left_anti"), "SELECT doc_id, source FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")


def _lang_counts(s: SparkSession, d: str, label: str) -> DataFrame:
    return read(s, d, "documents").select("doc_id", "source").join(read(s, d, "labels").where(label), "doc_id").groupBy("source").agg(F.count("*").alias("n"))


simple("outer_supports", lambda s, d: _lang_counts(s, d, "toxic = 1").withColumnRenamed("n", "n_toxic").join(_lang_counts(s, d, "quality = 0").withColumnRenamed("n", "n_bad"), "source", "full"), "SELECT source, n_toxic, n_bad FROM (SELECT source, count(*) AS n_toxic FROM documents JOIN labels USING (doc_id) WHERE toxic = 1 GROUP BY source) FULL JOIN (SELECT source, count(*) AS n_bad FROM documents JOIN labels USING (doc_id) WHERE quality = 0 GROUP BY source) USING (source)")
simple("left_supports", lambda s, d: read(s, d, "nation").join(read(s, d, "supplier").groupBy("s_nationkey").agg(F.count("*").alias("n")), F.col("n_nationkey") == F.col("s_nationkey"), "left").select("n_name", F.coalesce("n", F.lit(0)).alias("n")), "SELECT n_name, coalesce(n, 0) AS n FROM nation LEFT JOIN (SELECT s_nationkey, count(*) AS n FROM supplier GROUP BY 1) ON n_nationkey = s_nationkey")
@query("theta_prefix_pairs", """WITH tok AS (SELECT p_partkey, regexp_extract_all(lower(p_name), '[\\p{L}\\p{N}]+') AS t FROM part), names AS (SELECT DISTINCT array_to_string(t, ' ') AS b FROM tok), heads AS (SELECT DISTINCT t[1] AS a FROM tok WHERE len(t) > 0)
SELECT a, b FROM heads JOIN names ON starts_with(b, a || ' ')""")
def theta_prefix_pairs(s: SparkSession, d: str) -> DataFrame:
    """First words and the names that go on from them: a join on a condition that is no equality."""
    c = corpus.parts(s, d)
    heads, names = c.select(F.get("tokens", F.lit(0)).alias("a")).distinct(), c.select(F.array_join("tokens", " ").alias("b")).distinct()
    return heads.join(names, F.expr("startswith(b, concat(a, ' '))"))



@query("interval_events", "SELECT a.event_id AS event_id, count(*) AS near FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts WHERE a.event_type = 'error' GROUP BY a.event_id")
def interval_events(s: SparkSession, d: str) -> DataFrame:
    """Events of the same user in the hour up to each error; the interval is cut into hours, so that only two buckets meet."""
    e = read(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    hour = (F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000).cast("long")
    errors = e.where("event_type = 'error'").select("event_id", "user_id", F.col("ts").alias("at"), F.explode(F.array(hour, hour - 1)).alias("h"))
    rows = e.select("user_id", "ts", hour.alias("h")).join(errors, ["user_id", "h"]).where("ts <= at and ts >= at - interval 1 hour")
    return rows.groupBy("event_id").agg(F.count("*").alias("near"))


@query("asof_events", "SELECT event_id, (SELECT max(b.ts) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'error' AND b.ts <= a.ts) AS last_error FROM events a WHERE event_type = 'purchase'")
def asof_events(s: SparkSession, d: str) -> DataFrame:
    """The last error of the user up to each purchase: one pass over each user's events, no join."""
    e = read(s, d, "events").where("event_type in ('purchase', 'error')").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    last = F.max(F.when(F.col("event_type") == "error", F.col("ts"))).over(w)
    return e.withColumn("last_error", last).where("event_type = 'purchase'").select("event_id", "last_error")


@query("bigrams_selfjoin", f"SELECT doc_id, i AS pos, t[i] || ' ' || t[i + 1] AS bigram FROM (SELECT doc_id, t, unnest(range(1, len(t))) AS i FROM (SELECT item_id AS doc_id, regexp_extract_all(lower(text), '{corpus.TOKEN}') AS t FROM benchmark))")
def bigrams_selfjoin(s: SparkSession, d: str) -> DataFrame:
    one = corpus.benchmark(s, d).select("doc_id", F.posexplode("tokens").alias("p", "a")).select("doc_id", (F.col("p") + 1).cast("long").alias("pos"), "a")
    return one.join(one.select("doc_id", (F.col("pos") - 1).alias("pos"), F.col("a").alias("b")), ["doc_id", "pos"]).select("doc_id", "pos", F.concat_ws(" ", "a", "b").alias("bigram"))


@query("star_revenue_by_region", "SELECT r_name, count(*) AS n, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def star_revenue_by_region(s: SparkSession, d: str) -> DataFrame:
    fact = read(s, d, "lineitem").select("l_orderkey", "l_extendedprice").join(read(s, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    place = read(s, d, "customer").select("c_custkey", "c_nationkey").join(read(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(read(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "r_name")
    return fact.join(place, F.col("o_custkey") == F.col("c_custkey")).groupBy("r_name").agg(F.count("*").alias("n"), F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("revenue"))


# --- aggregates
simple("token_df", lambda s, d: corpus.documents(s, d).select(F.explode(F.array_distinct("tokens")).alias("token")).groupBy("token").agg(F.count("*").alias("df")), f"SELECT token, count(*) AS df FROM (SELECT DISTINCT doc_id, unnest(t) AS token FROM {TOK}) GROUP BY token")
simple("vocab_size", lambda s, d: corpus.documents(s, d).select(F.explode("tokens").alias("w")).agg(F.countDistinct("w").alias("n_words")), f"SELECT count(DISTINCT w) AS n_words FROM (SELECT unnest(t) AS w FROM {TOK})")
simple("vocab_size_approx", lambda s, d: corpus.documents(s, d).select(F.explode("tokens").alias("w")).agg(F.approx_count_distinct("w", 0.02).alias("n_words")), None)
simple("support_cube_lang_source", lambda s, d: read(s, d, "documents").cube("lang", "source").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("g")), "SELECT lang, source, count(*) AS n, CAST(grouping(lang, source) AS BIGINT) AS g FROM documents GROUP BY CUBE (lang, source)")
simple("rollup_events", lambda s, d: read(s, d, "events").rollup("event_type", F.to_date("ts").cast("string").alias("day")).agg(F.count("*").alias("n")), "SELECT event_type, day, count(*) AS n FROM (SELECT event_type, CAST(CAST(ts AS DATE) AS VARCHAR) AS day FROM events) GROUP BY ROLLUP (event_type, day)")
@query("support_two_sets", """WITH g AS (SELECT DISTINCT c.conv_id, c.turn, role, unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) AS token FROM conversations c)
SELECT token, count(*) AS sup_global, count(*) FILTER (WHERE role = 'user') AS sup_local FROM g GROUP BY token""")
def support_two_sets(s: SparkSession, d: str) -> DataFrame:
    """Supports over D and over D' in one scan."""
    t = read(s, d, "conversations").select("role", F.explode(F.array_distinct(corpus.tokens_of(F.col("text")))).alias("token"))
    return t.groupBy("token").agg(F.count("*").alias("sup_global"), F.count_if(F.col("role") == "user").alias("sup_local"))

simple("pivot_labels", lambda s, d: read(s, d, "labels").groupBy("quality").pivot("toxic", [0, 1]).agg(F.count("doc_id")).select("quality", F.coalesce("0", F.lit(0)).alias("clean"), F.coalesce("1", F.lit(0)).alias("toxic")), "SELECT quality, count(*) FILTER (WHERE toxic = 0) AS clean, count(*) FILTER (WHERE toxic = 1) AS toxic FROM labels GROUP BY quality")
simple("extremes_by_lang", lambda s, d: read(s, d, "documents").groupBy("lang").agg(F.max_by("doc_id", F.struct("n_chars", "doc_id")).alias("longest"), F.min("n_chars").alias("least"), F.bit_or("doc_id").alias("bits")), "SELECT lang, arg_max(doc_id, n_chars * 1000000000 + doc_id) AS longest, min(n_chars) AS least, bit_or(doc_id) AS bits FROM documents GROUP BY lang")
simple("length_percentiles", lambda s, d: read(s, d, "documents").groupBy("lang").agg(F.expr("percentile(n_chars, 0.5)").alias("p50"), F.expr("percentile(n_chars, 0.9)").alias("p90")), "SELECT lang, quantile_cont(n_chars, 0.5) AS p50, quantile_cont(n_chars, 0.9) AS p90 FROM documents GROUP BY lang")
simple("support_histogram", lambda s, d: read(s, d, "documents").groupBy(F.floor(F.log2(F.col("n_chars") + 1)).cast("int").alias("bin")).agg(F.count("*").alias("n")), "SELECT CAST(floor(log2(n_chars + 1)) AS INTEGER) AS bin, count(*) AS n FROM documents GROUP BY 1")

# --- windows
def _longest() -> WindowSpec:
    return Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")


def _in_time() -> WindowSpec:
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


simple("rank_docs", lambda s, d: read(s, d, "documents").select("doc_id", F.row_number().over(_longest()).alias("rn"), F.rank().over(Window.partitionBy("lang").orderBy("n_chars")).alias("rk"), F.dense_rank().over(Window.partitionBy("lang").orderBy("n_chars")).alias("dr"), F.ntile(4).over(_longest()).alias("quarter")), "SELECT doc_id, CAST(row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS INTEGER) AS rn, CAST(rank() OVER (PARTITION BY lang ORDER BY n_chars) AS INTEGER) AS rk, CAST(dense_rank() OVER (PARTITION BY lang ORDER BY n_chars) AS INTEGER) AS dr, CAST(ntile(4) OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS INTEGER) AS quarter FROM documents")
simple("topk_per_lang_docs", lambda s, d: read(s, d, "documents").withColumn("rn", F.row_number().over(_longest())).where("rn <= 3").select("lang", "rn", "doc_id"), "SELECT lang, CAST(rn AS INTEGER) AS rn, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS rn FROM documents) WHERE rn <= 3")
simple("running_events", lambda s, d: read(s, d, "events").select("event_id", F.count("*").over(_in_time().rowsBetween(Window.unboundedPreceding, 0)).alias("n"), F.lag("event_type").over(_in_time()).alias("before"), F.lead("event_type").over(_in_time()).alias("after"), F.first("event_type").over(_in_time()).alias("head")), "SELECT event_id, count(*) OVER w AS n, lag(event_type) OVER o AS before, lead(event_type) OVER o AS after, first_value(event_type) OVER w AS head FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), o AS (PARTITION BY user_id ORDER BY ts, event_id)")
simple("range_events", lambda s, d: read(s, d, "events").select("event_id", F.expr("count(*) over (partition by user_id order by ts range between interval 1 day preceding and current row)").alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events")


@query("sessions_batch", "SELECT user_id, session, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS session FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, session")
def sessions_batch(s: SparkSession, d: str) -> DataFrame:
    e = read(s, d, "events").withColumn("new", F.when(F.col("ts") - F.lag("ts").over(_in_time()) <= F.expr("interval 6 hours"), 0).otherwise(1))
    return e.withColumn("session", F.sum("new").over(_in_time().rowsBetween(Window.unboundedPreceding, 0))).groupBy("user_id", F.col("session").cast("decimal(38,0)").alias("session")).agg(F.count("*").alias("n"))


simple("window_tumbling", lambda s, d: read(s, d, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")

simple("rank_shares", lambda s, d: read(s, d, "documents").select("doc_id", F.percent_rank().over(Window.partitionBy("lang").orderBy("n_chars")).alias("pr"), F.cume_dist().over(Window.partitionBy("lang").orderBy("n_chars")).alias("cd"), F.ntile(4).over(_longest()).alias("quarter")), "SELECT doc_id, percent_rank() OVER (PARTITION BY lang ORDER BY n_chars) AS pr, cume_dist() OVER (PARTITION BY lang ORDER BY n_chars) AS cd, CAST(ntile(4) OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS INTEGER) AS quarter FROM documents")
simple("window_sliding", lambda s, d: ingest.windowed(read(s, d, "events"), "1 day", "12 hours").select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n"), "SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 12 HOUR]) AS w FROM events) GROUP BY 1, 2")
simple("window_session", lambda s, d: ingest.sessions(read(s, d, "events")).select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"), "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, k")

# --- sort, limit, sets
simple("sort_limit_offset", lambda s, d: read(s, d, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").offset(5).limit(20), "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20 OFFSET 5")
_ids = lambda s, d, where: read(s, d, "labels").where(where).select("doc_id")
simple("set_union", lambda s, d: _ids(s, d, "toxic = 1").unionByName(_ids(s, d, "quality = 0")).distinct(), "SELECT doc_id FROM labels WHERE toxic = 1 UNION SELECT doc_id FROM labels WHERE quality = 0")
simple("set_intersect", lambda s, d: _ids(s, d, "toxic = 1").intersect(_ids(s, d, "quality = 1")), "SELECT doc_id FROM labels WHERE toxic = 1 INTERSECT SELECT doc_id FROM labels WHERE quality = 1")
simple("set_except", lambda s, d: read(s, d, "documents").select("doc_id").exceptAll(_ids(s, d, "quality = 1")), "SELECT doc_id FROM documents EXCEPT ALL SELECT doc_id FROM labels WHERE quality = 1")
simple("set_intersect_all", lambda s, d: read(s, d, "labels").select("quality").intersectAll(read(s, d, "labels").select(F.col("toxic").alias("quality"))), "SELECT quality FROM labels INTERSECT ALL SELECT toxic FROM labels")

# --- functions
simple("fn_strings", lambda s, d: read(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.length("p_name").alias("n"), F.substring("p_name", 1, 4).alias("head"), F.concat_ws("-", "p_brand", F.trim("p_type")).alias("tag"), F.translate("p_name", "ae", "43").alias("leet"), F.levenshtein("p_name", "p_type").alias("lev")), "SELECT p_partkey, upper(p_name) AS up, CAST(length(p_name) AS INTEGER) AS n, substr(p_name, 1, 4) AS head, concat_ws('-', p_brand, trim(p_type)) AS tag, translate(p_name, 'ae', '43') AS leet, CAST(levenshtein(p_name, p_type) AS INTEGER) AS lev FROM part")
simple("fn_dates", lambda s, d: read(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.lit("2000-01-01").cast("date"), F.col("o_orderdate").cast("date")).alias("days"), F.date_format(F.trunc(F.col("o_orderdate").cast("date"), "month"), "yyyy-MM-dd").alias("month_start")), "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(DATE '2000-01-01' - CAST(o_orderdate AS DATE) AS INTEGER) AS days, strftime(date_trunc('month', CAST(o_orderdate AS DATE)), '%Y-%m-%d') AS month_start FROM orders")
simple("fn_math", lambda s, d: read(s, d, "part").select("p_partkey", F.pmod("p_partkey", F.lit(7)).alias("r"), F.least("p_size", F.lit(20)).alias("small"), F.shiftleft(F.col("p_partkey").cast("long"), 3).alias("shifted"), F.col("p_partkey").bitwiseAND(F.lit(12)).alias("masked"), F.pow(F.col("p_size").cast("double"), F.lit(2.0)).alias("square")), "SELECT p_partkey, p_partkey % 7 AS r, least(p_size, 20) AS small, CAST(p_partkey AS BIGINT) << 3 AS shifted, p_partkey & 12 AS masked, pow(CAST(p_size AS DOUBLE), 2.0) AS square FROM part")
simple("fn_arrays", lambda s, d: corpus.benchmark(s, d).select("doc_id", F.size("tokens").alias("n"), F.size(F.array_distinct("tokens")).alias("kinds"), F.array_join(F.slice("tokens", 1, 3), " ").alias("head"), F.aggregate("tokens", F.lit(0), lambda a, x: a + F.length(x)).alias("chars"), F.array_join(F.filter("tokens", lambda x: F.length(x) > 6), ",").alias("long"), F.array_position("tokens", "the").alias("the")), r"SELECT doc_id, CAST(len(t) AS INTEGER) AS n, CAST(len(list_distinct(t)) AS INTEGER) AS kinds, array_to_string(list_slice(t, 1, 3), ' ') AS head, CAST(list_sum(list_transform(t, lambda x: length(x))) AS INTEGER) AS chars, array_to_string(list_filter(t, lambda x: length(x) > 6), ',') AS long, CAST(coalesce(list_position(t, 'the'), 0) AS BIGINT) AS the FROM (SELECT item_id AS doc_id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS t FROM benchmark)")
simple("fn_maps", lambda s, d: read(s, d, "labels").select("doc_id", F.create_map(F.lit("quality"), "quality", F.lit("toxic"), "toxic").alias("m")).select("doc_id", F.element_at("m", "toxic").alias("toxic"), F.size(F.map_filter("m", lambda k, v: v > 0)).alias("n")), "SELECT doc_id, toxic, CAST((quality > 0) AS INTEGER) + CAST((toxic > 0) AS INTEGER) AS n FROM labels")
simple("fn_json", lambda s, d: read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k")), "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")


simple("fn_binary", lambda s, d: read(s, d, "part").select("p_partkey", F.hex(F.encode("p_name", "utf-8")).alias("bytes"), F.octet_length("p_name").cast("long").alias("n"), F.decode(F.unhex(F.hex(F.encode("p_name", "utf-8"))), "utf-8").alias("back"), (F.struct("p_size", "p_partkey") < F.struct(F.lit(20), F.lit(100).cast('long'))).alias("before")), "SELECT p_partkey, hex(encode(p_name)) AS bytes, CAST(octet_length(encode(p_name)) AS BIGINT) AS n, p_name AS back, (p_size < 20 OR (p_size = 20 AND p_partkey < 100)) AS before FROM part")


@query("sql_support", "SELECT lang, count(*) AS n FROM documents WHERE n_chars >= 1000 GROUP BY lang")
def sql_support(s: SparkSession, d: str) -> DataFrame:
    return s.sql("SELECT lang, count(*) AS n FROM {docs} WHERE n_chars >= :least GROUP BY lang", args={"least": 1000}, docs=read(s, d, "documents"))


@query("udtf_windows", r"SELECT doc_id, pos, array_to_string(list_slice(t, pos, pos + 2), ' ') AS run FROM (SELECT doc_id, t, CAST(unnest(range(1, len(t) + 1)) AS INTEGER) AS pos FROM (SELECT item_id AS doc_id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS t FROM benchmark))")
def udtf_windows(s: SparkSession, d: str) -> DataFrame:
    register_udtf(s)
    corpus.benchmark(s, d).createOrReplaceTempView("phrasemine_tokens")
    return s.sql("SELECT doc_id, w.pos, w.run FROM phrasemine_tokens, LATERAL phrase_windows(tokens, 3) w")
