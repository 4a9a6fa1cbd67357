"""Other texts, attributes and Boolean words, and the relational surface around the indexes."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from slicetext.functions import hashing, text
from slicetext.operators import baselines, boolean, postings, workload
from slicetext.plans import sqltext
from slicetext.plans.archive import Archive
from slicetext.plans.design import Design
from slicetext.plans.experiments import ORACLES, PUBLISHED, QUERIES, Q, U, asked, query, r6

ONE = PUBLISHED[0][2]


def _single(units, design=ONE):
    return postings.buckets(postings.single_pairs(units, design), ["slot"], design.bucket_capacity)


# --- Boolean words -------------------------------------------------------------------------

def _boolean_sql(test: str) -> str:
    return f"""WITH {U}, {Q}, b AS (SELECT * FROM q WHERE kind = 'hit'), qa AS (SELECT DISTINCT b.query_id, v.unit_id FROM b JOIN vw v USING (word)),
m AS (SELECT query_id // 2 AS pair_id, unit_id, bool_or(query_id % 2 = 0) AS a, bool_or(query_id % 2 = 1) AS b FROM qa GROUP BY ALL)
SELECT p.pair_id, (SELECT count(*) FROM m WHERE m.pair_id = p.pair_id AND ({test})) AS n_units FROM (SELECT DISTINCT query_id // 2 AS pair_id FROM b) p"""


def _boolean(spark, sf_dir, how):
    """The words of the query set that the archive has, two by two, through the one-level index; pairs without an answer stay."""
    archive = Archive.of(spark, sf_dir)
    hits = archive.hits.select("query_id", "word")
    near = workload.resolve(postings.single_search(_single(archive.units), hits, ONE), baselines.scan(archive.units, hits)).where("is_actual")
    pairs = boolean.pairs_of(hits)
    found = boolean.combine(near.select("query_id", "unit_id"), pairs, how).groupBy("pair_id").agg(F.count("*").alias("n_units"))
    return pairs.select("pair_id").distinct().join(found, "pair_id", "left").na.fill(0, ["n_units"])


@query(_boolean_sql("a AND b"))
def boolean_and(spark, sf_dir):
    return _boolean(spark, sf_dir, "and")


@query(_boolean_sql("a OR b"))
def boolean_or(spark, sf_dir):
    return _boolean(spark, sf_dir, "or")


@query(_boolean_sql("a AND NOT b"))
def boolean_not(spark, sf_dir):
    return _boolean(spark, sf_dir, "not")


# --- other kinds of documents ----------------------------------------------------------------


def _kind_sql(table, key, column):
    units = sqltext.units(None, table, key, column)
    return f"""WITH {units}, others AS (SELECT DISTINCT word FROM (SELECT unnest({sqltext.words_of("coalesce(text, '')")}) AS word FROM documents)),
s AS (SELECT word, 'hit' AS kind FROM (SELECT word FROM (SELECT DISTINCT word FROM vw) ORDER BY md5(word), word LIMIT 1000) UNION ALL SELECT word, 'miss' FROM (SELECT word FROM others WHERE word NOT IN (SELECT word FROM tf) ORDER BY md5(word), word LIMIT 1000)),
c AS (SELECT DISTINCT s.word, v.unit_id, s.word = v.word AS own FROM s JOIN vw v ON {sqltext.slot('s.word', 32_000)} = {sqltext.slot('v.word', 32_000)})
SELECT s.kind, s.word, count(DISTINCT unit_id) AS candidates, count(DISTINCT CASE WHEN own THEN unit_id END) AS actual FROM s LEFT JOIN c USING (word) GROUP BY s.kind, s.word"""


def _kind(spark, sf_dir, source, key, column):
    """A thousand words of another kind of text and a thousand of documents that it lacks, in the one-level index."""
    archive = Archive(text.tokenize(text.spread(source), column, key), width=None)
    others = text.tokenize(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    queries = archive.hits.unionByName(archive.misses(others))
    found = workload.resolve(postings.single_search(_single(archive.units), queries, ONE), baselines.scan(archive.units, queries))
    counts = found.groupBy("query_id").agg(F.count("*").alias("candidates"), F.count(F.when(F.col("is_actual"), 1)).alias("actual"))
    return queries.join(counts, "query_id", "left").na.fill(0, ["candidates", "actual"]).select("kind", "word", "candidates", "actual")


@query(_kind_sql("(SELECT page_id, regexp_replace(html, '<[^>]*>', ' ', 'g') AS body FROM pages)", "page_id", "body"))
def pages_search(spark, sf_dir):
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", F.regexp_replace("html", "<[^>]*>", " ").alias("body"))
    return _kind(spark, sf_dir, pages, "page_id", "body")


@query(_kind_sql("(SELECT conv_id * 1048576 + turn AS turn_id, text FROM conversations)", "turn_id", "text"))
def conversations_search(spark, sf_dir):
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select((F.col("conv_id") * text.BLOCKS + F.col("turn")).alias("turn_id"), "text")
    return _kind(spark, sf_dir, turns, "turn_id", "text")


@query(_kind_sql("benchmark", "item_id", "text"))
def benchmark_search(spark, sf_dir):
    return _kind(spark, sf_dir, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), "item_id", "text")


# --- attributes as words ----------------------------------------------------------------------

ATTRIBUTES = {
    "part": ("p_partkey", ["p_brand", "p_type", "p_size"], "p_brand = 'Brand#23' AND p_size = 10"),
    "orders": ("o_orderkey", ["o_orderpriority", "o_orderstatus"], None),
}


def _attribute_units(spark, sf_dir):
    part = spark.read.parquet(f"{sf_dir}/part.parquet")
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    pair = lambda c: F.concat(F.lit(f"{c}="), F.coalesce(F.col(c).cast("string"), F.lit("")))
    one = part.select((F.col("p_partkey") * 2).alias("unit_id"), F.array(pair("p_brand"), pair("p_type"), pair("p_size")).alias("vocab"))
    two = orders.select((F.col("o_orderkey") * 2 + 1).alias("unit_id"), F.array(pair("o_orderpriority"), pair("o_orderstatus")).alias("vocab"))
    return one.unionByName(two)


@query("""SELECT 'p_brand=' || p_brand AS word, count(*) AS n_units FROM part GROUP BY 1 UNION ALL SELECT 'p_size=' || p_size, count(*) FROM part GROUP BY 1 UNION ALL SELECT 'p_type=' || p_type, count(*) FROM part GROUP BY 1
UNION ALL SELECT 'o_orderpriority=' || o_orderpriority, count(*) FROM orders GROUP BY 1 UNION ALL SELECT 'o_orderstatus=' || o_orderstatus, count(*) FROM orders GROUP BY 1""")
def attribute_search(spark, sf_dir):
    """Formatted attributes as words ``column=value``: every value searched in the two-level index."""
    units = _attribute_units(spark, sf_dir)
    design = Design(slots=1000, code_bits=16, record_bucket=36)
    values = workload.vocabulary(units)
    queries = values.select(F.xxhash64("word").alias("query_id"), "word")
    stored = postings.buckets(postings.double_pairs(units, design), ["slot", "code"], design.bucket_capacity)
    found = workload.resolve(postings.double_search(stored, queries, design), baselines.scan(units, queries)).where("is_actual")
    return found.groupBy("query_id").agg(F.count("*").alias("n_units")).join(F.broadcast(queries), "query_id").select("word", "n_units")


@query("SELECT k, count(*) AS n_events, round(sum(value), 6) AS total FROM (SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, value FROM events) GROUP BY k")
def event_props(spark, sf_dir):
    """JSON attributes of events."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    return events.select(F.from_json("props", "k bigint")["k"].alias("k"), "value").groupBy("k").agg(F.count("*").alias("n_events"), r6(F.sum("value")).alias("total"))


# --- relational surface --------------------------------------------------------------------------


@query(f"WITH {U}, {Q}, a AS (SELECT DISTINCT v.unit_id // 1048576 AS doc_id FROM q JOIN vw v USING (word)) SELECT d.lang, count(*) AS n_docs FROM documents d WHERE d.doc_id IN (SELECT doc_id FROM a) GROUP BY d.lang")
def semi_join_answers(spark, sf_dir):
    archive = Archive.of(spark, sf_dir)
    found = baselines.scan(archive.units, archive.hits).select(F.floor(F.col("unit_id") / text.BLOCKS).alias("doc_id"))
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang").join(found, "doc_id", "left_semi").groupBy("lang").agg(F.count("*").alias("n_docs"))


@query(f"""WITH {U}, {Q}, c AS (SELECT DISTINCT q.query_id, v.unit_id FROM q JOIN vw v ON {sqltext.slot('q.word', 32_000)} = {sqltext.slot('v.word', 32_000)}), a AS (SELECT q.query_id, v.unit_id FROM q JOIN vw v USING (word))
SELECT q.kind, count(*) AS false_drops FROM (SELECT * FROM c EXCEPT SELECT * FROM a) x JOIN q USING (query_id) GROUP BY q.kind""")
def anti_join_false_drops(spark, sf_dir):
    archive = Archive.of(spark, sf_dir)
    queries = asked(archive, spark, sf_dir)
    false = postings.single_search(_single(archive.units), queries, ONE).join(baselines.scan(archive.units, queries), ["query_id", "unit_id"], "left_anti")
    return false.join(F.broadcast(queries), "query_id").groupBy("kind").agg(F.count("*").alias("false_drops"))


@query(f"""WITH {U}, l AS (SELECT unit_id, CAST(strlen(array_to_string(words, ' ')) + 1 AS BIGINT) AS n FROM unit), o AS (SELECT unit_id, CAST(sum(n) OVER (ORDER BY unit_id) - n AS BIGINT) AS byte_off, n FROM l)
SELECT b AS byte, unit_id FROM (SELECT unnest(range(0, t, 997)) AS b FROM (SELECT CAST(sum(n) AS BIGINT) AS t FROM l)) p JOIN o ON b >= byte_off AND b < byte_off + n""")
def range_join_bytes(spark, sf_dir):
    """Which unit holds each of many addresses over the whole text file: an equi-join on pages with the range as residue."""
    placed = text.text_file(Archive.of(spark, sf_dir).split)
    total = placed.agg(F.coalesce(F.sum("byte_len"), F.lit(0)).alias("n")).first()["n"]
    return _holding(placed, spark.range(0, total, 997))


def _holding(placed, addresses):
    paged = placed.select("unit_id", "byte_off", "byte_len", F.explode(F.sequence("page_first", F.col("page_first") + F.col("n_pages") - 1)).alias("page"))
    bytes_ = addresses.select(F.col("id").alias("byte"), F.floor(F.col("id") / text.PAGE).alias("page"))
    return paged.join(bytes_, "page").where((F.col("byte") >= F.col("byte_off")) & (F.col("byte") < F.col("byte_off") + F.col("byte_len"))).select("byte", "unit_id")


@query("""WITH o AS (SELECT o_custkey, o_orderkey, o_orderdate FROM orders), r AS (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS n FROM o)
SELECT a.o_orderkey, b.o_orderkey AS previous, CAST(date_diff('day', b.o_orderdate, a.o_orderdate) AS BIGINT) AS days FROM r a LEFT JOIN r b ON a.o_custkey = b.o_custkey AND b.n = a.n - 1""")
def asof_previous_order(spark, sf_dir):
    """As-of: each order with its customer's last one before it, by a window instead of a join."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    order = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    days = F.datediff("o_orderdate", F.lag("o_orderdate").over(order)).cast("long")
    return orders.select("o_orderkey", F.lag("o_orderkey").over(order).alias("previous"), days.alias("days"))


@query("SELECT lang, source, count(*) AS n_docs, CAST(sum(n_chars) AS BIGINT) AS chars, CAST(grouping(lang, source) AS BIGINT) AS level FROM documents GROUP BY ROLLUP (lang, source)")
def lang_source_rollup(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return docs.rollup("lang", "source").agg(F.count("*").alias("n_docs"), F.sum("n_chars").alias("chars"), F.grouping_id().alias("level"))


@query(f"""WITH {U}, {sqltext.grid(PUBLISHED)}, {sqltext.structures()}, {sqltext.levels()} SELECT method, level, CAST(sum(bytes) AS BIGINT) AS bytes, CAST(sum(n_buckets) AS BIGINT) AS n_buckets FROM lv GROUP BY CUBE (method, level)""")
def footprint_cube(spark, sf_dir):
    from slicetext.operators import measures

    grid = measures.grid_of(spark, PUBLISHED)
    levels = measures.footprint(measures.structures(Archive.of(spark, sf_dir).units, grid), grid)
    return levels.cube("method", "level").agg(F.sum("bytes").alias("bytes"), F.sum("n_buckets").alias("n_buckets"))


@query(f"WITH {U}, d AS (SELECT d.lang, v.word, count(*) AS df FROM vw v JOIN documents d ON d.doc_id = v.unit_id // 1048576 GROUP BY ALL) SELECT lang, CAST(r AS INTEGER) AS place, word, df FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY df DESC, word) AS r FROM d) WHERE r <= 10")
def top_words_by_lang(spark, sf_dir):
    archive = Archive.of(spark, sf_dir)
    langs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang")
    counts = archive.units.select("doc_id", F.explode("vocab").alias("word")).join(langs, "doc_id").groupBy("lang", "word").agg(F.count("*").alias("df"))
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("df"), "word"))
    return counts.withColumn("place", place).where("place <= 10").select("lang", "place", "word", "df")


@query(f"""WITH {U}, p AS (SELECT DISTINCT {sqltext.slot('word', 32_000)} AS slot, unit_id FROM vw), g AS (SELECT slot, unit_id - coalesce(lag(unit_id) OVER (PARTITION BY slot ORDER BY unit_id), 0) AS gap FROM p)
SELECT slot, count(*) AS n_ptrs, CAST(sum(CASE WHEN gap < 128 THEN 1 WHEN gap < 16384 THEN 2 WHEN gap < 2097152 THEN 3 WHEN gap < 268435456 THEN 4 ELSE 5 END) AS BIGINT) AS gap_bytes FROM g GROUP BY slot""")
def gap_coded_postings(spark, sf_dir):
    """Chains as differences of neighbouring pointers: bytes in a seven-bit code."""
    pairs = postings.single_pairs(Archive.of(spark, sf_dir).units, ONE)
    gap = F.col("unit_id") - F.coalesce(F.lag("unit_id").over(Window.partitionBy("slot").orderBy("unit_id")), F.lit(0))
    size = F.when(F.col("gap") < 128, 1).when(F.col("gap") < 16384, 2).when(F.col("gap") < 2097152, 3).when(F.col("gap") < 268435456, 4).otherwise(5)
    return pairs.select("slot", gap.alias("gap")).groupBy("slot").agg(F.count("*").alias("n_ptrs"), F.sum(size).alias("gap_bytes"))


@query(f"""WITH {U}, {Q}, a AS (SELECT DISTINCT v.unit_id // 1048576 AS doc_id FROM q JOIN vw v USING (word)) SELECT l.quality, l.toxic, count(*) AS n_labels, count(a.doc_id) AS answered FROM labels l LEFT JOIN a USING (doc_id) GROUP BY ALL""")
def outer_join_labels(spark, sf_dir):
    archive = Archive.of(spark, sf_dir)
    found = baselines.scan(archive.units, archive.hits).select(F.floor(F.col("unit_id") / text.BLOCKS).alias("doc_id"), F.lit(1).alias("hit")).distinct()
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return labels.join(found, "doc_id", "left").groupBy("quality", "toxic").agg(F.count("*").alias("n_labels"), F.count("hit").alias("answered"))


@query(f"WITH {U}, c AS (SELECT unit_id, word, count(*) AS tf FROM (SELECT unit_id, unnest(words) AS word FROM unit) GROUP BY ALL) SELECT unit_id, word, tf FROM c WHERE tf >= 3 AND word NOT IN (SELECT word FROM stop)")
def repeated_words_map(spark, sf_dir):
    """Words that a block has three times or more, through a map of counts inside the row."""
    return _repeated(Archive.of(spark, sf_dir).units)


def _repeated(units):
    counts = F.map_from_entries(F.transform("vocab", lambda w: F.struct(w, F.size(F.filter("words", lambda x: x == w)).cast("long"))))
    return units.select("unit_id", F.explode(F.map_filter(counts, lambda _, n: n >= 3)).alias("word", "tf"))


@query("""SELECT lang, CAST(quantile_cont(n_chars, 0.5) AS DOUBLE) AS median, CAST(min(n_chars) AS BIGINT) AS least, CAST(max(n_chars) AS BIGINT) AS most FROM documents GROUP BY lang""")
def text_length_percentiles(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return docs.groupBy("lang").agg(F.percentile("n_chars", 0.5).alias("median"), F.min("n_chars").alias("least"), F.max("n_chars").alias("most"))


@query(f"WITH {sqltext.units(None)}, x AS (SELECT word FROM vw WHERE unit_id % 2 = 0 INTERSECT SELECT word FROM vw WHERE unit_id % 2 = 1), y AS (SELECT word FROM vw WHERE unit_id % 2 = 0 EXCEPT SELECT word FROM vw WHERE unit_id % 2 = 1) SELECT (SELECT count(*) FROM x) AS both, (SELECT count(*) FROM y) AS only_even, (SELECT count(DISTINCT word) FROM vw) AS either")
def vocabulary_sets(spark, sf_dir):
    """Vocabularies of even and odd documents: intersection, difference, union."""
    words = Archive.of(spark, sf_dir, width=None).units.select("unit_id", F.explode("vocab").alias("word"))
    even, odd = words.where("unit_id % 2 = 0").select("word"), words.where("unit_id % 2 = 1").select("word")
    both = even.intersect(odd).agg(F.count("*").alias("both"))
    only = even.distinct().join(odd.distinct(), "word", "left_anti").agg(F.count("*").alias("only_even"))
    return both.crossJoin(only).crossJoin(even.union(odd).distinct().agg(F.count("*").alias("either")))  # one row each


@query(f"""WITH {U}, w AS (SELECT DISTINCT word FROM vw), s AS (SELECT {sqltext.slot('word', 32_000)} AS slot, count(*) AS n FROM w GROUP BY 1) SELECT CAST(t AS INTEGER) AS tile, count(*) AS n_slots, CAST(sum(n) AS BIGINT) AS n_words FROM (SELECT *, ntile(10) OVER (ORDER BY n, slot) AS t FROM s) GROUP BY t""")
def slot_load_tiles(spark, sf_dir):
    """Tenths of the slots by load."""
    slots = Archive.of(spark, sf_dir).words.groupBy(hashing.slot(F.col("word"), 32_000).alias("slot")).agg(F.count("*").alias("n"))
    return slots.withColumn("tile", F.ntile(10).over(Window.orderBy("n", "slot"))).groupBy("tile").agg(F.count("*").alias("n_slots"), F.sum("n").alias("n_words"))  # bounded by the directory


@query("SELECT CAST(date_trunc('hour', ts) AS TIMESTAMP) AS hour, event_type, count(*) AS n_events, round(sum(value), 6) AS total FROM events GROUP BY ALL")
def events_tumbling(spark, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    grouped = events.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n_events"), r6(F.sum("value")).alias("total"))
    return grouped.select(F.col("w.start").cast("timestamp_ntz").alias("hour"), "event_type", "n_events", "total")


@query("SELECT CAST(to_timestamp(s * 1800) AT TIME ZONE 'UTC' AS TIMESTAMP) AS start, count(*) AS n_events FROM (SELECT unnest([floor(epoch(ts))::BIGINT // 1800, floor(epoch(ts))::BIGINT // 1800 - 1]) AS s FROM events) GROUP BY s")
def events_sliding(spark, sf_dir):
    """One-hour windows that slide by half an hour."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    return events.groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n_events")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n_events")


@query("""WITH o AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM o)
SELECT user_id, count(DISTINCT n) AS sessions, count(*) AS n_events FROM s GROUP BY user_id""")
def events_session(spark, sf_dir):
    """Sessions of a user that half an hour of silence ends."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    sessions = events.groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n"))
    return sessions.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n_events"))


@query()
def sketches(spark, sf_dir):
    """V, D and frequent words by sketches: approximate, so tests compare them with the exact ones."""
    archive = Archive.of(spark, sf_dir)
    words = archive.units.select("unit_id", F.explode("vocab").alias("word"))
    return words.agg(F.approx_count_distinct("word", 0.02).alias("vocabulary_rough"), F.hll_sketch_estimate(F.hll_sketch_agg("word")).alias("vocabulary_hll"), F.theta_sketch_estimate(F.theta_sketch_agg("word")).alias("vocabulary_theta"), F.count_distinct("word").alias("vocabulary"))


__all__ = ["ORACLES", "QUERIES"]
