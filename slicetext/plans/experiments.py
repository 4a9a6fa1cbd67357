"""The experiments as named queries, each with the SQL that checks it.

Units are logical blocks of 157 words of `documents` unless a name says otherwise.
Doubles are rounded to six places on both sides.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from slicetext.functions import hashing, text
from slicetext.functions.held import hold
from slicetext.operators import baselines, measures, postings, signatures, workload
from slicetext.plans import cost, sqltext
from slicetext.plans.archive import Archive
from slicetext.plans.design import DOUBLE, EXACT, ROWS, SINGLE, SLICES, Design

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


def r6(c: str | F.Column):
    return F.round(F.col(c) if isinstance(c, str) else c, 6)


def asked(archive: Archive, spark: SparkSession, sf_dir: str) -> DataFrame:
    """A thousand words of the archive and a thousand of conversations that it lacks."""
    other = text.tokenize(spark.read.parquet(f"{sf_dir}/conversations.parquet"), "text", "conv_id")
    return archive.hits.unionByName(archive.misses(other))


U = sqltext.units()
#: The published settings of each method.
PUBLISHED = [
    (0, SINGLE, Design(slots=32_000, code_bits=0)), (1, SINGLE, Design(slots=64_000, code_bits=0)),
    (2, DOUBLE, Design(slots=1000, record_bucket=36)), (3, DOUBLE, Design(slots=2000, record_bucket=24)),
    (4, EXACT, Design(slots=1000, record_bucket=76)), (5, EXACT, Design(slots=2000, record_bucket=40)),
]
#: A prime near the published range, and the nearest whole m at the blocks' vocabulary.
SIGNED = Design(width=997, m=9)
SPARSE = Design(slots=8192, code_bits=0)
GRID, BUILT, READS = sqltext.grid(PUBLISHED), sqltext.structures(), sqltext.reads()
Q = sqltext.queries()


# --- text ----------------------------------------------------------------------------


@query(f"WITH {U} SELECT word, tf FROM stop")
def stop_words(spark, sf_dir):
    return text.stop_words(text.tokenize(spark.read.parquet(f"{sf_dir}/documents.parquet")))


PARAMETERS = """SELECT (SELECT count(*) FROM unit) AS n_units, (SELECT round(avg(strlen(array_to_string(words, ' ')) + 1), 6) FROM unit) AS mean_bytes,
  (SELECT CAST(sum(strlen(array_to_string(words, ' ')) + 1) AS BIGINT) FROM unit) AS text_bytes,
  round((SELECT count(*) FROM vw) / (SELECT count(*) FROM unit), 6) AS mean_vocab, (SELECT round(avg(len(list_distinct(words))), 6) FROM unit) AS mean_distinct,
  (SELECT CAST(sum(len(words)) AS BIGINT) FROM unit) AS n_words, (SELECT count(*) FROM vw) AS pairs, (SELECT count(DISTINCT word) FROM vw) AS vocabulary,
  round((SELECT count(*) / count(DISTINCT word) FROM vw), 6) AS mean_units"""


def _parameters(archive: Archive) -> DataFrame:
    found = text.describe(archive.units)
    return found.select("n_units", r6("mean_bytes").alias("mean_bytes"), "text_bytes", r6("mean_vocab").alias("mean_vocab"), r6("mean_distinct").alias("mean_distinct"), "n_words", "pairs", "vocabulary", r6("mean_units").alias("mean_units"))


@query(f"WITH {U} {PARAMETERS}")
def collection_params(spark, sf_dir):
    return _parameters(Archive.of(spark, sf_dir))


@query(f"WITH {sqltext.units(None)} {PARAMETERS}")
def collection_params_documents(spark, sf_dir):
    return _parameters(Archive.of(spark, sf_dir, width=None))


@query(f"WITH {U} SELECT n_vocab, count(*) AS n_units FROM (SELECT u.unit_id, count(v.word) AS n_vocab FROM unit u LEFT JOIN vw v USING (unit_id) GROUP BY u.unit_id) GROUP BY n_vocab")
def unit_vocab_counts(spark, sf_dir):
    return Archive.of(spark, sf_dir).units.groupBy(F.size("vocab").cast("long").alias("n_vocab")).agg(F.count("*").alias("n_units"))


@query()
def blocks_equal_vocab(spark, sf_dir):
    """Blocks of 58 distinct non-common words: cut word by word, so checked by tests instead of SQL."""
    archive = Archive.of(spark, sf_dir)
    blocks = text.unit_vocab(text.blocks_by_distinct(archive.tokens, archive.stops), archive.stops)
    return blocks.groupBy(F.size("vocab").alias("n_vocab")).agg(F.count("*").alias("n_units"), F.sum(F.size("words")).alias("n_words"))


@query(f"""WITH {U}, l AS (SELECT unit_id, CAST(strlen(array_to_string(words, ' ')) + 1 AS BIGINT) AS byte_len FROM unit),
o AS (SELECT *, CAST(coalesce(sum(byte_len) OVER (ORDER BY unit_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS byte_off FROM l)
SELECT unit_id, byte_off, byte_len, byte_off // 1024 AS page_first, (byte_off + byte_len - 1) // 1024 - byte_off // 1024 + 1 AS n_pages FROM o""")
def text_file(spark, sf_dir):
    return text.text_file(Archive.of(spark, sf_dir).split).select("unit_id", "byte_off", "byte_len", "page_first", "n_pages")


# --- hashing ---------------------------------------------------------------------------


@query(f"""WITH {U}, w AS (SELECT DISTINCT word FROM vw)
SELECT substr(word, 1, 1) AS initial, count(*) AS n_words, CAST(sum({sqltext.slot('word', 32_000)}) AS BIGINT) AS slots, CAST(sum({sqltext.code('word', 8)}) AS BIGINT) AS codes,
  CAST(sum({sqltext.slot('word', 1000)} * 256 + {sqltext.code('word', 8)}) AS BIGINT) AS joints, CAST(sum({' + '.join(sqltext.position('word', 997, str(i)) for i in range(9))}) AS BIGINT) AS positions
FROM w GROUP BY 1""")
def hash_checksums(spark, sf_dir):
    words = Archive.of(spark, sf_dir).words
    w = F.col("word")
    added = F.aggregate(hashing.positions(w, 997, 9), F.lit(0).cast("long"), lambda s, p: s + p)
    return words.groupBy(F.substring(w, 1, 1).alias("initial")).agg(
        F.count("*").alias("n_words"), F.sum(hashing.slot(w, 32_000)).alias("slots"), F.sum(hashing.code(w, 8)).alias("codes"),
        F.sum(hashing.joint(hashing.slot(w, 1000), hashing.code(w, 8), 8)).alias("joints"), F.sum(added).alias("positions"),
    )


@query(f"""WITH {U}, v AS (SELECT count(DISTINCT word) AS v FROM vw), s AS (SELECT {sqltext.slot('word', 32_000)} AS slot, count(*) AS w FROM (SELECT DISTINCT word FROM vw) GROUP BY 1),
n AS (SELECT w, count(*) AS n FROM s GROUP BY w UNION ALL SELECT 0, 32000 - count(*) FROM s)
SELECT n.w AS n_words, n.n AS n_slots, round(32000 * exp(lgamma(v + 1.0) - lgamma(n.w + 1.0) - lgamma(v - n.w + 1.0) - n.w * ln(32000.0::DOUBLE) + (v - n.w) * ln(1 - 1.0 / 32000::DOUBLE)), 4) AS expected FROM n, v""")
def slot_load(spark, sf_dir):
    """Words in a slot, seen and by the binomial model."""
    counts = hold(text.term_counts(Archive.of(spark, sf_dir).tokens))  # words, not texts
    common = counts.orderBy(F.desc("tf"), "word").limit(text.STOP_WORDS).collect()
    words = counts.where(~F.col("word").isin([r["word"] for r in common])).select("word")
    slots = words.groupBy(hashing.slot(F.col("word"), 32_000).alias("slot")).agg(F.count("*").alias("w"))
    rows = slots.groupBy("w").agg(F.count("*").alias("n")).collect()  # a row a load: at most one a slot
    v, used = sum(r["w"] * r["n"] for r in rows), sum(r["n"] for r in rows)
    seen = spark.createDataFrame([(0, 32_000 - used), *((r["w"], r["n"]) for r in rows)], "w long, n long")
    terms = spark.createDataFrame([(v,)], "v long").select(F.explode(cost.binomial_terms(F.col("v"), F.lit(32_000).cast("long"))).alias("t")).select("t.w", "t.p")
    return seen.join(F.broadcast(terms), "w").select(F.col("w").alias("n_words"), F.col("n").alias("n_slots"), F.round(32_000 * F.col("p"), 4).alias("expected"))


# --- signatures --------------------------------------------------------------------------

AT = f"SELECT DISTINCT unit_id, unnest([{', '.join(sqltext.position('word', SIGNED.width, str(i)) for i in range(SIGNED.m))}]) AS p FROM vw"
ASKED_AT = f"SELECT DISTINCT query_id, unnest([{', '.join(sqltext.position('word', SIGNED.width, str(i)) for i in range(SIGNED.m))}]) AS p FROM q"
SLICED = f"""pt AS ({AT}), qa AS ({ASKED_AT}), qn AS (SELECT query_id, count(*) AS n FROM qa GROUP BY query_id),
cand AS (SELECT qa.query_id, pt.unit_id FROM qa JOIN pt USING (p) GROUP BY qa.query_id, pt.unit_id HAVING count(*) = (SELECT n FROM qn WHERE qn.query_id = qa.query_id)),
act AS (SELECT q.query_id, vw.unit_id FROM q JOIN vw USING (word))
SELECT q.query_id, q.kind, (SELECT count(*) FROM cand WHERE cand.query_id = q.query_id) AS candidates, (SELECT count(*) FROM act WHERE act.query_id = q.query_id) AS actual FROM q"""


def _answers(candidates: DataFrame, actual: DataFrame, queries: DataFrame) -> DataFrame:
    """Candidates and actual units of every query, those without any included."""
    found = workload.resolve(candidates, actual).groupBy("query_id").agg(F.count("*").alias("candidates"), F.count(F.when(F.col("is_actual"), 1)).alias("actual"))
    return queries.select("query_id", "kind").join(found, "query_id", "left").na.fill(0, ["candidates", "actual"])


@query(f"WITH {U}, pt AS ({AT}), n AS (SELECT u.unit_id, count(pt.p) AS w FROM unit u LEFT JOIN pt USING (unit_id) GROUP BY u.unit_id) SELECT CAST(w AS INTEGER) AS weight, count(*) AS n_units FROM n GROUP BY w")
def row_sig_weight(spark, sf_dir):
    rows = signatures.row_signatures(Archive.of(spark, sf_dir).units, SIGNED)
    return rows.groupBy(signatures.weight(F.col("sig")).alias("weight")).agg(F.count("*").alias("n_units"))


@query(f"WITH {U}, {Q}, {SLICED}")
def row_sig_candidates(spark, sf_dir):
    """The whole query set by a scan of row signatures."""
    archive = Archive.of(spark, sf_dir)
    return _by_rows(archive, asked(archive, spark, sf_dir))


def _by_rows(archive: Archive, queries: DataFrame) -> DataFrame:
    rows = signatures.row_signatures(archive.units, SIGNED)
    return _answers(signatures.row_search(rows, queries, SIGNED), baselines.scan(archive.units, queries), queries)


@query(f"""WITH {U}, s AS (SELECT u.unit_id, count(DISTINCT {sqltext.slot('v.word', 8192)}) FILTER (v.word IS NOT NULL) AS n FROM unit u LEFT JOIN vw v USING (unit_id) GROUP BY u.unit_id),
b AS (SELECT *, CAST(pow(2, floor(log2(greatest(1.0, 8192 * 0.6931471805599453::DOUBLE / greatest(n, 1))))) AS BIGINT) AS size FROM s)
SELECT n AS n_set, ceil(8192 / size)::BIGINT + n + n * round(log2(size))::BIGINT AS coded_bits, count(*) AS n_units FROM b GROUP BY ALL""")
def coded_row_size(spark, sf_dir):
    rows = signatures.coded_rows(Archive.of(spark, sf_dir).units, SPARSE)
    return rows.groupBy(F.size("sparse").cast("long").alias("n_set"), signatures.coded_bits(F.col("sparse"), 8192).alias("coded_bits")).agg(F.count("*").alias("n_units"))


@query(f"""WITH {U}, {Q}, c AS (SELECT q.query_id, count(DISTINCT v.unit_id) AS candidates, count(DISTINCT CASE WHEN v.word = q.word THEN v.unit_id END) AS actual
  FROM q JOIN vw v ON {sqltext.slot('q.word', 8192)} = {sqltext.slot('v.word', 8192)} GROUP BY q.query_id)
SELECT q.query_id, q.kind, coalesce(candidates, 0) AS candidates, coalesce(actual, 0) AS actual FROM q LEFT JOIN c USING (query_id)""")
def coded_row_search(spark, sf_dir):
    archive = Archive.of(spark, sf_dir)
    queries = asked(archive, spark, sf_dir)
    return _answers(signatures.coded_search(signatures.coded_rows(archive.units, SPARSE), queries, SPARSE), baselines.scan(archive.units, queries), queries)


@query(f"WITH {U}, pt AS ({AT}) SELECT CAST(p AS INTEGER) AS slice, count(*) AS n_bits FROM pt GROUP BY p")
def slice_popcount(spark, sf_dir):
    stored = signatures.slices(signatures.numbered(Archive.of(spark, sf_dir).units), SIGNED)
    return stored.groupBy("slice").agg(F.sum(F.bitmap_count("bits")).alias("n_bits"))


@query(f"WITH {U}, {Q}, {SLICED}")
def slice_search(spark, sf_dir):
    archive = Archive.of(spark, sf_dir)
    queries = asked(archive, spark, sf_dir)
    units = signatures.numbered(archive.units)
    return _answers(signatures.slice_search(signatures.slices(units, SIGNED), units, queries, SIGNED), baselines.scan(archive.units, queries), queries)


# --- postings ------------------------------------------------------------------------------


@query(f"WITH {U}, p AS (SELECT DISTINCT {sqltext.slot('word', 32_000)} AS slot, unit_id FROM vw) SELECT slot, count(*) AS n_ptrs, (count(*) + 15) // 16 AS n_buckets FROM p GROUP BY slot")
def single_chain_lengths(spark, sf_dir):
    design = PUBLISHED[0][2]
    return postings.directory(postings.single_pairs(Archive.of(spark, sf_dir).units, design), ["slot"], design.bucket_capacity)


@query(f"""WITH {U}, p AS (SELECT DISTINCT {sqltext.slot('word', 32_000)} AS slot, unit_id FROM vw), b AS (SELECT *, (row_number() OVER (PARTITION BY slot ORDER BY unit_id) - 1) // 16 AS bucket_no FROM p)
SELECT slot, bucket_no, count(*) AS n, min(unit_id) AS first_unit, max(unit_id) AS last_unit FROM b GROUP BY slot, bucket_no""")
def single_buckets(spark, sf_dir):
    """The buckets themselves, numbered in two levels (here with small ranges)."""
    design = PUBLISHED[0][2]
    made = postings.buckets(postings.single_pairs(Archive.of(spark, sf_dir).units, design), ["slot"], design.bucket_capacity, span=1 << 28)
    return made.select("slot", "bucket_no", F.size("ptrs").cast("long").alias("n"), F.array_min("ptrs").alias("first_unit"), F.array_max("ptrs").alias("last_unit"))


SINGLE_SQL = f"""WITH {U}, {Q}, c AS (SELECT q.query_id, count(DISTINCT v.unit_id) AS candidates, count(DISTINCT CASE WHEN v.word = q.word THEN v.unit_id END) AS actual
  FROM q JOIN vw v ON {sqltext.slot('q.word', 32_000)} = {sqltext.slot('v.word', 32_000)} GROUP BY q.query_id)
SELECT q.query_id, q.kind, coalesce(candidates, 0) AS candidates, coalesce(actual, 0) AS actual FROM q LEFT JOIN c USING (query_id)"""


@query(SINGLE_SQL)
def single_search(spark, sf_dir):
    archive, design = Archive.of(spark, sf_dir), PUBLISHED[0][2]
    queries = asked(archive, spark, sf_dir)
    stored = postings.buckets(postings.single_pairs(archive.units, design), ["slot"], design.bucket_capacity)
    return _answers(postings.single_search(stored, queries, design), baselines.scan(archive.units, queries), queries)


@query(f"""WITH {U}, {sqltext.grid(PUBLISHED[2:3])}, {BUILT} SELECT slot, count(*) AS n_records, max(inner_no) + 1 AS n_buckets FROM two GROUP BY slot""")
def double_intermediate(spark, sf_dir):
    design = PUBLISHED[2][2]
    recs = postings.records(postings.double_pairs(Archive.of(spark, sf_dir).units, design), design)
    return recs.groupBy("slot").agg(F.count("*").alias("n_records"), (F.max("ibucket_no") + 1).alias("n_buckets"))


@query(f"""WITH {U}, {Q}, c AS (SELECT q.query_id, count(DISTINCT v.unit_id) AS candidates, count(DISTINCT CASE WHEN v.word = q.word THEN v.unit_id END) AS actual
  FROM q JOIN vw v ON {sqltext.slot('q.word', 1000)} = {sqltext.slot('v.word', 1000)} AND {sqltext.code('q.word', 8)} = {sqltext.code('v.word', 8)} GROUP BY q.query_id)
SELECT q.query_id, q.kind, coalesce(candidates, 0) AS candidates, coalesce(actual, 0) AS actual FROM q LEFT JOIN c USING (query_id)""")
def double_search(spark, sf_dir):
    archive, design = Archive.of(spark, sf_dir), PUBLISHED[2][2]
    queries = asked(archive, spark, sf_dir)
    stored = postings.buckets(postings.double_pairs(archive.units, design), ["slot", "code"], design.bucket_capacity)
    return _answers(postings.double_search(stored, queries, design), baselines.scan(archive.units, queries), queries)


@query("SELECT 0::BIGINT AS only_joint, 0::BIGINT AS only_double, n AS both FROM (WITH " + U + f", p AS (SELECT DISTINCT {sqltext.slot('word', 1000)} * 256 + {sqltext.code('word', 8)} AS slot, unit_id FROM vw) SELECT count(*) AS n FROM p)")
def joint_equivalence(spark, sf_dir):
    """Postings of the two-level method against one level with the concatenated hash: equal both ways."""
    archive, design = Archive.of(spark, sf_dir), PUBLISHED[2][2]
    one = postings.single_pairs(archive.units, design, lambda w: hashing.joint(hashing.slot(w, design.slots), hashing.code(w, design.code_bits), design.code_bits))
    two = postings.double_pairs(archive.units, design).select(hashing.joint(F.col("slot"), F.col("code"), design.code_bits).alias("slot"), "unit_id")
    tagged = one.withColumn("side", F.lit(1)).unionByName(two.withColumn("side", F.lit(2))).groupBy("slot", "unit_id").agg(F.sum("side").alias("s"))
    return tagged.agg(F.count(F.when(F.col("s") == 1, 1)).alias("only_joint"), F.count(F.when(F.col("s") == 2, 1)).alias("only_double"), F.count(F.when(F.col("s") == 3, 1)).alias("both"))


SCAN_SQL = f"WITH {U}, {Q}, a AS (SELECT q.query_id, count(*) AS n FROM q JOIN vw USING (word) GROUP BY q.query_id) SELECT q.query_id, q.kind, coalesce(a.n, 0) AS n_units FROM q LEFT JOIN a USING (query_id)"


@query(SCAN_SQL)
def exact_word_search(spark, sf_dir):
    """The method without false drops: what it returns is the scan's answer."""
    archive, design = Archive.of(spark, sf_dir), PUBLISHED[4][2]
    queries = asked(archive, spark, sf_dir)
    recs = postings.word_records(archive.units, design)
    stored = postings.exact_buckets(archive.units, recs, design)
    found = postings.exact_search(stored, recs, archive.units, queries, design).groupBy("query_id").agg(F.count("*").alias("n_units"))
    return queries.select("query_id", "kind").join(found, "query_id", "left").na.fill(0, ["n_units"])


@query(SCAN_SQL)
def scan_answers(spark, sf_dir):
    archive = Archive.of(spark, sf_dir)
    queries = asked(archive, spark, sf_dir)
    found = baselines.scan(archive.units, queries).groupBy("query_id").agg(F.count("*").alias("n_units"))
    return queries.select("query_id", "kind").join(found, "query_id", "left").na.fill(0, ["n_units"])


@query(f"WITH {U} SELECT word, count(*) AS df, CAST(strlen(word) + 1 + 4 + 4 * count(*) AS BIGINT) AS bytes FROM vw GROUP BY word")
def inverted_hash(spark, sf_dir):
    found = baselines.inverted_sizes(Archive.of(spark, sf_dir).units)
    return found.select("word", "df", F.col("bytes").cast("long").alias("bytes"))


@query(f"WITH {U} SELECT word, count(*) AS df, min(unit_id) AS first_unit FROM vw WHERE word >= 'an' AND word < 'ao' GROUP BY word")
def inverted_sorted_prefix(spark, sf_dir):
    found = baselines.with_prefix(baselines.inverted_sorted(Archive.of(spark, sf_dir).units), "an")
    return found.select("word", "df", F.element_at("ptrs", 1).alias("first_unit"))


@query(f"WITH {U} SELECT count(DISTINCT unit_id) AS n_units FROM vw WHERE word >= 'an' AND word < 'ao'")
def ordered_slot_prefix(spark, sf_dir):
    """Units with a word of a prefix through order-preserving slots, false ones dropped."""
    archive = Archive.of(spark, sf_dir)
    cuts = hashing.cut_points(archive.words, 256)
    stored = postings.buckets(postings.single_pairs(archive.units, SPARSE, lambda w: hashing.ordered_slot(w, cuts)), ["slot"], SPARSE.bucket_capacity)
    near = postings.ordered_search(stored, cuts, "an")
    return archive.units.where(F.exists("vocab", lambda w: w.startswith("an"))).join(near, "unit_id", "left_semi").agg(F.count("*").alias("n_units"))


@query(SINGLE_SQL)
def single_indirect_search(spark, sf_dir):
    """One-level slices with positions and a pointer table."""
    archive, design = Archive.of(spark, sf_dir), PUBLISHED[0][2]
    queries = asked(archive, spark, sf_dir)
    units = signatures.numbered(archive.units)
    stored = postings.buckets(postings.indirect_pairs(units, design), ["slot"], design.bucket_capacity)
    return _answers(postings.indirect_search(stored, units, queries, design), baselines.scan(archive.units, queries), queries)


MATRIX = "((997 * n_units + 8191) // 8192)"


@query(f"""WITH {U}, {sqltext.sizes()}, {Q}, pt AS ({AT}), qa AS ({ASKED_AT}), qn AS (SELECT query_id, count(*) AS n FROM qa GROUP BY query_id),
cand AS (SELECT query_id, count(*) AS n FROM (SELECT qa.query_id, pt.unit_id FROM qa JOIN pt USING (p) GROUP BY qa.query_id, pt.unit_id HAVING count(*) = (SELECT n FROM qn WHERE qn.query_id = qa.query_id)) GROUP BY query_id),
df AS (SELECT q.query_id, count(*) AS df FROM q JOIN vw USING (word) GROUP BY q.query_id),
m AS (SELECT q.kind, avg(coalesce(c.n, 0)) AS found, avg((coalesce(c.n, 0) - coalesce(d.df, 0)) / ((SELECT n_units FROM coll) - coalesce(d.df, 0))) AS fd, avg(n.n) AS m FROM q LEFT JOIN cand c USING (query_id) LEFT JOIN df d USING (query_id) JOIN qn n USING (query_id) GROUP BY q.kind)
SELECT kind, round(fd, 6) AS false_drop, round({MATRIX} + found, 6) AS row_reads, round(m * ((n_units + 8191) // 8192) + found, 6) AS slice_reads, round((SELECT count(*) FROM pt) / n_units + 1, 6) AS slice_insert, 997.0::DOUBLE AS slice_insert_all FROM m, coll""")
def signature_reads(spark, sf_dir):
    """Row signatures and plain slices simulated: false drops, pages of the matrix and pointers read, bits written."""
    archive, d = Archive.of(spark, sf_dir), SIGNED
    queries = asked(archive, spark, sf_dir)
    units = signatures.numbered(archive.units)
    stored = signatures.slices(units, d)
    answers = _answers(signatures.slice_search(stored, units, queries, d), baselines.scan(archive.units, queries), queries)
    n, bits = archive.size["n_units"], d.page * d.byte_bits
    m = queries.select("query_id", F.size(F.array_distinct(hashing.positions(F.col("word"), d.width, d.m))).alias("m"))
    found = answers.join(F.broadcast(m), "query_id").groupBy("kind").agg(F.avg("candidates").alias("found"), F.avg((F.col("candidates") - F.col("actual")) / (n - F.col("actual"))).alias("fd"), F.avg("m").alias("m"))
    written = stored.agg((F.sum(F.bitmap_count("bits")) / n + 1).alias("written"))  # one row
    return found.crossJoin(F.broadcast(written)).select(
        "kind", r6("fd").alias("false_drop"), r6(-(-d.width * n // bits) + F.col("found")).alias("row_reads"), r6(F.col("m") * -(-n // bits) + F.col("found")).alias("slice_reads"), r6("written").alias("slice_insert"), F.lit(float(d.width)).alias("slice_insert_all"),
    )


# --- measures against the model -----------------------------------------------------------------


def _measured(spark, sf_dir):
    archive = Archive.of(spark, sf_dir)
    grid = measures.grid_of(spark, PUBLISHED)
    return archive, grid, measures.structures(archive.units, grid)


def _model_rows(designs: list = PUBLISHED) -> list[dict]:
    keep = ("slots", "code_bits", "posting_bucket", "record_bucket", "pointer", "page", "byte_bits", "width")
    return [{"design_id": i, "method": m, **{k: getattr(d, k) for k in keep}} for i, m, d in designs]


def _predicted(spark, archive: Archive) -> DataFrame:
    return cost.predict(cost.designs(spark, _model_rows()).crossJoin(F.broadcast(cost.collection(spark, archive.size))))


def _searched(spark, sf_dir):
    archive, grid, built = _measured(spark, sf_dir)
    queries = asked(archive, spark, sf_dir)
    actual = queries.join(built["words"].select("word", F.col("n").alias("df")), "word").select("query_id", "df")
    return archive, built, grid, measures.false_drop(measures.search_reads(built, queries, grid), actual, archive.size["n_units"])


ON = "des AS (SELECT dsg.*, coll.* FROM dsg, coll)"
MEASURED = f"WITH {U}, {sqltext.sizes()}, {Q}, {GRID}, {BUILT}, {READS}, df AS (SELECT word, count(*) AS df FROM vw GROUP BY word), qd AS (SELECT q.query_id, coalesce(df.df, 0) AS df FROM q LEFT JOIN df USING (word)), " + """
fd AS (SELECT r.design_id, r.method, r.kind, avg((r.candidates - d.df) / ((SELECT n_units FROM coll) - d.df)) AS false_drop, avg(r.reads) AS reads, avg(r.candidates) AS units FROM r JOIN qd d USING (query_id) GROUP BY ALL), """ + f"{sqltext.designs(_model_rows())}, {ON}, {sqltext.model()}"
LEVELS = f"WITH {U}, {sqltext.sizes()}, {GRID}, {BUILT}, {sqltext.levels()}, {sqltext.space()}"


@query(MEASURED + """ SELECT f.design_id, f.method, p.slots, f.kind, round(f.false_drop, 6) AS measured, round(p.false_drop, 6) AS model FROM fd f JOIN pred p USING (design_id)""")
def false_drop_by_method(spark, sf_dir):
    archive, _, _, found = _searched(spark, sf_dir)
    model = _predicted(spark, archive).select("design_id", "slots", F.col("false_drop").alias("model"))
    return found.join(F.broadcast(model), "design_id").select("design_id", "method", "slots", "kind", r6("false_drop").alias("measured"), r6("model").alias("model"))


@query(MEASURED + """ SELECT f.design_id, f.method, p.slots, f.kind, round(f.reads, 6) AS measured, round(CASE f.kind WHEN 'hit' THEN p.index_hit ELSE p.index_miss END, 6) AS model,
  round(f.reads + f.units * p.mean_bytes / p.page, 6) AS with_text FROM fd f JOIN pred p USING (design_id)""")
def reads_by_method(spark, sf_dir):
    """Index reads of hits and misses, and with the text of all candidates, against the model."""
    archive, _, _, found = _searched(spark, sf_dir)
    model = _predicted(spark, archive).select("design_id", "slots", "index_hit", "index_miss", "mean_bytes", "page")
    return found.join(F.broadcast(model), "design_id").select(
        "design_id", "method", "slots", "kind", r6("reads").alias("measured"), r6(F.when(F.col("kind") == "hit", F.col("index_hit")).otherwise(F.col("index_miss"))).alias("model"),
        r6(F.col("reads") + F.col("units") * F.col("mean_bytes") / F.col("page")).alias("with_text"),
    )


@query(LEVELS + " SELECT design_id, method, level, n_buckets, bytes FROM lv")
def space_by_level(spark, sf_dir):
    _, grid, built = _measured(spark, sf_dir)
    return measures.footprint(built, grid)


@query(LEVELS + f", {sqltext.designs(_model_rows())}, {ON}, {sqltext.model()} SELECT s.design_id, s.method, round(s.space_pages, 6) AS measured, round(p.space_pages, 6) AS model, round(100 * s.space_pages * p.page / (p.n_units * p.mean_bytes), 6) AS measured_pct, round(p.space_pct, 6) AS model_pct FROM sp s JOIN pred p USING (design_id)")
def space_model(spark, sf_dir):
    archive, grid, built = _measured(spark, sf_dir)
    model = _predicted(spark, archive).select("design_id", F.col("space_pages").alias("model"), "space_pct", "page", "n_units", "mean_bytes")
    return measures.space(measures.footprint(built, grid), grid).join(F.broadcast(model), "design_id").select(
        "design_id", "method", r6("space_pages").alias("measured"), r6("model").alias("model"), r6(100 * F.col("space_pages") * F.col("page") / (F.col("n_units") * F.col("mean_bytes"))).alias("measured_pct"), r6("space_pct").alias("model_pct"),
    )


@query(f"WITH {U}, {sqltext.sizes()}, {GRID}, {BUILT}, {sqltext.inserts()}, {sqltext.designs(_model_rows())}, {ON}, {sqltext.model()} SELECT i.design_id, i.method, round(i.as_was, 6) AS as_was, round(i.final, 6) AS final, round(p.insert, 6) AS model FROM ins i JOIN pred p USING (design_id)")
def insert_accesses(spark, sf_dir):
    archive, grid, built = _measured(spark, sf_dir)
    model = _predicted(spark, archive).select("design_id", F.col("insert").alias("model"))
    return measures.insertions(built, grid, archive.size["n_units"]).join(F.broadcast(model), "design_id").select("design_id", "method", r6("as_was").alias("as_was"), r6("final").alias("final"), r6("model").alias("model"))


ERRORS_SQL = f"""WITH {U}, {sqltext.sizes()}, {Q}, {GRID}, {BUILT}, {READS}, df AS (SELECT word, count(*) AS df FROM vw GROUP BY word), qd AS (SELECT q.query_id, coalesce(df.df, 0) AS df FROM q LEFT JOIN df USING (word)),
fd AS (SELECT r.design_id, r.kind, avg((r.candidates - d.df) / ((SELECT n_units FROM coll) - d.df)) AS false_drop, avg(r.reads) AS reads FROM r JOIN qd d USING (query_id) GROUP BY ALL),
{sqltext.levels()}, {sqltext.space()}, {sqltext.inserts()}, {sqltext.designs(_model_rows())}, {ON}, {sqltext.model()},
e AS (
  SELECT p.method, 'reads' AS measure, abs(p.index_hit - f.reads) / f.reads AS e FROM fd f JOIN pred p USING (design_id) WHERE f.kind = 'hit'
  UNION ALL SELECT p.method, 'reads', abs(p.index_miss - f.reads) / f.reads FROM fd f JOIN pred p USING (design_id) WHERE f.kind = 'miss'
  UNION ALL SELECT p.method, 'false_drop', CASE WHEN f.false_drop = 0 THEN CASE WHEN p.false_drop = 0 THEN 0 END ELSE abs(p.false_drop - f.false_drop) / f.false_drop END FROM fd f JOIN pred p USING (design_id) WHERE f.kind = 'miss'
  UNION ALL SELECT p.method, 'space', abs(p.space_pages - s.space_pages) / s.space_pages FROM sp s JOIN pred p USING (design_id)
  UNION ALL SELECT p.method, 'insert', abs(p.insert - i.final) / i.final FROM ins i JOIN pred p USING (design_id)
)
SELECT measure, round(max(e) FILTER (method = 'single'), 6) AS single, round(max(e) FILTER (method = 'double'), 6) AS double, round(max(e) FILTER (method = 'exact_word'), 6) AS exact_word FROM e GROUP BY measure"""


@query(ERRORS_SQL)
def relative_error(spark, sf_dir):
    """The table of relative errors: largest over the settings of a method, by measure."""
    archive, built, grid, found = _searched(spark, sf_dir)
    predicted = _predicted(spark, archive)
    reads = F.when(F.col("kind") == "hit", F.lit("reads_hit")).otherwise(F.lit("reads_miss"))
    measured = found.select("design_id", reads.alias("measure"), F.col("reads").alias("value"))
    measured = measured.unionByName(found.where("kind = 'miss'").select("design_id", F.lit("false_drop").alias("measure"), F.col("false_drop").alias("value")))
    measured = measured.unionByName(measures.space(measures.footprint(built, grid), grid).select("design_id", F.lit("space").alias("measure"), F.col("space_pages").alias("value")))
    measured = measured.unionByName(measures.insertions(built, grid, archive.size["n_units"]).select("design_id", F.lit("insert").alias("measure"), F.col("final").alias("value")))
    model = predicted.selectExpr("design_id", "method", "stack(5, 'reads_hit', index_hit, 'reads_miss', index_miss, 'false_drop', false_drop, 'space', space_pages, 'insert', insert) AS (measure, value)")
    errors = measures.relative_error(model, measured).withColumn("measure", F.regexp_replace("measure", "_(hit|miss)$", ""))
    return errors.groupBy("measure").pivot("method", [SINGLE, DOUBLE, EXACT]).agg(r6(F.max("error")))


@query(f"WITH {U}, {Q}, df AS (SELECT word, count(*) AS df FROM vw GROUP BY word) SELECT round(avg(df.df), 6) AS mean_found, round((SELECT count(*) / count(DISTINCT word) FROM vw), 6) AS expected FROM q JOIN df USING (word)")
def qualifying_units(spark, sf_dir):
    """Mean number of units that a hit's word is in, over the queries and by the model."""
    archive = Archive.of(spark, sf_dir)
    df = archive.units.select(F.explode("vocab").alias("word")).groupBy("word").agg(F.count("*").alias("df"))
    found = archive.hits.join(df, "word").agg(r6(F.avg("df")).alias("mean_found"))
    return found.crossJoin(df.agg(r6(F.sum("df") / F.count("*")).alias("expected")))  # one row each


@query(f"""WITH {U}, {sqltext.sizes()}, {GRID}, rare AS (SELECT word FROM vw GROUP BY word HAVING count(*) <= 16), all_vw AS (SELECT * FROM vw), pw AS (SELECT 'all' AS words, unit_id, word FROM vw UNION ALL SELECT 'rare', unit_id, word FROM vw WHERE word IN (SELECT word FROM rare)),
p AS (SELECT words, {sqltext.slot('word', 32_000)} AS slot, unit_id, count(*) AS n_words FROM pw GROUP BY ALL), c AS (SELECT words, slot, (count(*) + 15) // 16 AS chain FROM p GROUP BY ALL),
b AS (SELECT *, row_number() OVER (PARTITION BY words, slot ORDER BY unit_id) - 1 AS before FROM p)
SELECT c.words, CAST(sum(c.chain) AS BIGINT) AS n_buckets, round(sum(c.chain) / 32000, 6) AS miss_chain,
  (SELECT round(avg(c2.chain), 6) FROM (SELECT DISTINCT words, word FROM pw) w JOIN c c2 ON c2.words = w.words AND c2.slot = {sqltext.slot('w.word', 32_000)} WHERE w.words = c.words) AS hit_chain,
  (SELECT round(sum(n_words * (2 + (before + 15) // 16)) / (SELECT n_units FROM coll), 6) FROM b WHERE b.words = c.words) AS insert_as_was FROM c GROUP BY c.words""")
def frequent_word_ablation(spark, sf_dir):
    """Chains and insertions with all words and with those of at most one bucket: what frequent words cost."""
    archive, design = Archive.of(spark, sf_dir), PUBLISHED[0][2]
    words = archive.units.select("unit_id", F.explode("vocab").alias("word"))
    rare = words.groupBy("word").agg(F.count("*").alias("df")).where(F.col("df") <= design.bucket_capacity).select("word")
    both = words.withColumn("words", F.lit("all")).unionByName(words.join(rare, "word", "left_semi").select("unit_id", "word").withColumn("words", F.lit("rare")))
    both = both.withColumn("slot", hashing.slot(F.col("word"), design.slots))
    pairs = both.groupBy("words", "slot", "unit_id").agg(F.count("*").alias("n_words"))
    chains = pairs.groupBy("words", "slot").agg(F.ceil(F.count("*") / design.bucket_capacity).alias("chain"))
    miss = chains.groupBy("words").agg(F.sum("chain").alias("n_buckets"), r6(F.sum("chain") / design.slots).alias("miss_chain"))
    hit = both.select("words", "slot", "word").distinct().join(chains, ["words", "slot"]).groupBy("words").agg(r6(F.avg("chain")).alias("hit_chain"))
    before = F.row_number().over(Window.partitionBy("words", "slot").orderBy("unit_id")) - 1
    was = pairs.withColumn("before", before).groupBy("words").agg(r6(F.sum(F.col("n_words") * (2 + F.ceil(F.col("before") / design.bucket_capacity))) / archive.size["n_units"]).alias("insert_as_was"))
    return miss.join(hit, "words").join(was, "words")


@query(f"""WITH {U}, o AS (SELECT word, row_number() OVER (ORDER BY md5(word || ':' || unit_id), word) AS o FROM vw), p AS (SELECT DISTINCT {sqltext.slot('word', 32_000)} AS slot, unit_id FROM vw), c AS (SELECT slot, (count(*) + 15) // 16 AS chain FROM p GROUP BY slot)
SELECT round(avg(1 + c.chain), 6) AS reads, CAST(max(c.chain) AS DOUBLE) AS longest FROM o JOIN c ON c.slot = {sqltext.slot('o.word', 32_000)} WHERE o <= 1000""")
def weighted_query_reads(spark, sf_dir):
    """Reads of the one-level index when words are asked as often as they are used."""
    archive, design = Archive.of(spark, sf_dir), PUBLISHED[0][2]
    chains = postings.directory(postings.single_pairs(archive.units, design), ["slot"], design.bucket_capacity)
    drawn = workload.weighted(archive.units).withColumn("slot", hashing.slot(F.col("word"), design.slots))
    return chains.join(F.broadcast(drawn), "slot").agg(r6(F.avg(1 + F.col("n_buckets"))).alias("reads"), F.max("n_buckets").cast("double").alias("longest"))


@query(f"""WITH {U}, v AS (SELECT CAST(round(count(DISTINCT word) / 0.85) AS BIGINT) AS s FROM vw), p AS (SELECT DISTINCT {sqltext.slot('word', '(SELECT s FROM v)')} AS slot, unit_id FROM vw)
SELECT (SELECT s FROM v) AS slots, count(DISTINCT slot) AS used, round(count(*) / (SELECT s FROM v) / (SELECT count(*) FROM unit), 6) AS false_drop FROM p""")
def dense_hashing(spark, sf_dir):
    """The one-level index with a table as full as traditional hashing has it (85 % of words to slots)."""
    archive = Archive.of(spark, sf_dir)
    n = archive.size
    slots = int(n["vocabulary"] / 0.85 + 0.5)
    pairs = postings.single_pairs(archive.units, Design(slots=slots, code_bits=0))
    return pairs.agg(F.lit(slots).cast("long").alias("slots"), F.count_distinct("slot").alias("used"), r6(F.count("*") / slots / n["n_units"]).alias("false_drop"))


LEVELS_OF_TREE = "greatest(1, ceil(ln(greatest(2, (SELECT vocabulary FROM coll))) / ln(greatest(2.0, 0.7 * 1024 / 12.0))))"


@query(f"""WITH {U}, {sqltext.sizes()}, {Q}, df AS (SELECT word, count(*) AS df FROM vw GROUP BY word)
SELECT q.kind, CAST({LEVELS_OF_TREE} AS BIGINT) AS levels, round(avg({LEVELS_OF_TREE} + ceil(coalesce(df.df, 0) * 4 / 1024)), 6) AS reads,
  round(100 * ((SELECT sum(strlen(word) + 5) / 0.7 + sum(4 * df) FROM df)) / (SELECT n_units * mean_bytes FROM coll), 6) AS space_pct FROM q LEFT JOIN df USING (word) GROUP BY q.kind""")
def tree_reads(spark, sf_dir):
    """A tree over the stored words, for comparison: a page a level, then the word's list; pages 70 % full."""
    archive = Archive.of(spark, sf_dir)
    n = archive.size
    levels = baselines.tree_levels(n["vocabulary"])
    counts = baselines.inverted_sizes(archive.units)
    space = counts.agg((100 * (F.sum(F.octet_length("word") + 5) / 0.7 + F.sum(4 * F.col("df"))) / (n["n_units"] * n["mean_bytes"])).alias("space"))
    found = asked(archive, spark, sf_dir).join(counts.select("word", "df"), "word", "left").withColumn("df", F.coalesce("df", F.lit(0)))
    reads = found.groupBy("kind").agg(r6(F.avg(levels + F.ceil(F.col("df") * 4 / 1024))).alias("reads"))
    return reads.crossJoin(F.broadcast(space)).select("kind", F.lit(levels).cast("long").alias("levels"), "reads", r6("space").alias("space_pct"))  # one row beside two


# --- curves over the size of the directory ---------------------------------------------------------

#: Directories from about a hundredth of a word's slot each to more slots than words.
CURVES = [
    *((i, SINGLE, Design(slots=n, code_bits=0)) for i, n in enumerate((2000, 8000, 32_000, 128_000))),
    *((i, DOUBLE, Design(slots=n, record_bucket=36)) for i, n in enumerate((125, 500, 2000, 8000), 4)),
    *((i, EXACT, Design(slots=n, record_bucket=76)) for i, n in enumerate((125, 500, 2000, 8000), 8)),
]


@query(f"""WITH {U}, {sqltext.sizes()}, {Q}, {sqltext.grid(CURVES)}, {BUILT}, {READS}, {sqltext.levels()}, {sqltext.space()}, {sqltext.inserts()}, df AS (SELECT word, count(*) AS df FROM vw GROUP BY word),
qd AS (SELECT q.query_id, coalesce(df.df, 0) AS df FROM q LEFT JOIN df USING (word)),
fd AS (SELECT r.design_id, avg((r.candidates - d.df) / ((SELECT n_units FROM coll) - d.df)) FILTER (r.kind = 'miss') AS false_drop, avg(r.reads) FILTER (r.kind = 'hit') AS hit, avg(r.reads) FILTER (r.kind = 'miss') AS miss FROM r JOIN qd d USING (query_id) GROUP BY r.design_id),
{sqltext.designs(_model_rows(CURVES))}, {ON}, {sqltext.model()}
SELECT p.design_id, p.method, p.slots, round(p.vocabulary / p.slots, 6) AS words_a_slot, round(f.false_drop, 6) AS false_drop, round(p.false_drop, 6) AS false_drop_model, round(f.hit, 6) AS hit, round(p.index_hit, 6) AS hit_model, round(f.miss, 6) AS miss, round(p.index_miss, 6) AS miss_model,
  round(100 * s.space_pages * p.page / (p.n_units * p.mean_bytes), 6) AS space_pct, round(p.space_pct, 6) AS space_pct_model, round(i.as_was, 6) AS insert_as_was, round(i.final, 6) AS insert_final, round(p.insert, 6) AS insert_model
FROM pred p JOIN fd f USING (design_id) JOIN sp s USING (design_id) JOIN ins i USING (design_id)""")
def directory_curves(spark, sf_dir):
    """Every measure of the posting methods, simulated and by the model, over words a slot."""
    archive = Archive.of(spark, sf_dir)
    grid = measures.grid_of(spark, CURVES)
    built = measures.structures(archive.units, grid)
    queries, n = asked(archive, spark, sf_dir), archive.size
    found = measures.false_drop(measures.search_reads(built, queries, grid), queries.join(built["words"].select("word", F.col("n").alias("df")), "word").select("query_id", "df"), n["n_units"])
    of = lambda kind, c: F.max(F.when(F.col("kind") == kind, F.col(c)))
    found = found.groupBy("design_id").agg(of("miss", "false_drop").alias("fd"), of("hit", "reads").alias("hit"), of("miss", "reads").alias("miss"))
    space = measures.space(measures.footprint(built, grid), grid).select("design_id", "space_pages")
    inserted = measures.insertions(built, grid, n["n_units"]).select("design_id", "as_was", "final")
    model = cost.predict(cost.designs(spark, _model_rows(CURVES)).crossJoin(F.broadcast(cost.collection(spark, n))))
    model = model.select("design_id", "method", "slots", "page", "false_drop", "index_hit", "index_miss", "space_pct", "insert")
    return found.join(space, "design_id").join(inserted, "design_id").join(F.broadcast(model), "design_id").select(
        "design_id", "method", "slots", r6(n["vocabulary"] / F.col("slots")).alias("words_a_slot"), r6("fd").alias("false_drop"), r6("false_drop").alias("false_drop_model"), r6("hit").alias("hit"), r6("index_hit").alias("hit_model"), r6("miss").alias("miss"), r6("index_miss").alias("miss_model"),
        r6(100 * F.col("space_pages") * F.col("page") / (n["n_units"] * n["mean_bytes"])).alias("space_pct"), r6("space_pct").alias("space_pct_model"), r6("as_was").alias("insert_as_was"), r6("final").alias("insert_final"), r6("insert").alias("insert_model"),
    )


# --- at equal space, and the rejected record ------------------------------------------------------

#: Postings buckets of four pointers, which fit a long-tailed vocabulary, at about the same space for each method.
EVEN = [
    (0, SINGLE, Design(slots=64_000, code_bits=0, posting_bucket=20)),
    (1, DOUBLE, Design(slots=2000, code_bits=8, posting_bucket=20, record_bucket=64)),
    (2, EXACT, Design(slots=2000, code_bits=8, posting_bucket=20, record_bucket=76)),
]


@query(f"""WITH {U}, {sqltext.sizes()}, {Q}, {sqltext.grid(EVEN)}, {BUILT}, {READS}, {sqltext.levels()}, {sqltext.space()},
k AS (SELECT design_id, method, avg(reads) FILTER (kind = 'hit') AS hit, avg(reads) FILTER (kind = 'miss') AS miss, avg(candidates) FILTER (kind = 'hit') AS found FROM r GROUP BY ALL)
SELECT k.design_id, k.method, round(100 * s.space_pages * 1024 / (n_units * mean_bytes), 6) AS space_pct, round(hit, 6) AS index_hit, round(miss, 6) AS index_miss, round(hit + found * mean_bytes / 1024, 6) AS total_hit FROM k JOIN sp s USING (design_id), coll""")
def head_to_head(spark, sf_dir):
    """The posting methods measured side by side at about equal space."""
    archive = Archive.of(spark, sf_dir)
    grid = measures.grid_of(spark, EVEN)
    built = measures.structures(archive.units, grid)
    reads = measures.search_reads(built, asked(archive, spark, sf_dir), grid)
    of = lambda kind, c: F.avg(F.when(F.col("kind") == kind, F.col(c)))
    means = reads.groupBy("design_id", "method").agg(of("hit", "reads").alias("hit"), of("miss", "reads").alias("miss"), of("hit", "candidates").alias("found"))
    n = archive.size
    return means.join(measures.space(measures.footprint(built, grid), grid).select("design_id", "space_pages"), "design_id").select(
        "design_id", "method", r6(100 * F.col("space_pages") * 1024 / (n["n_units"] * n["mean_bytes"])).alias("space_pct"), r6("hit").alias("index_hit"), r6("miss").alias("index_miss"), r6(F.col("hit") + F.col("found") * n["mean_bytes"] / 1024).alias("total_hit"),
    )


#: Records with a pointer to the word, and with the word itself at its mean length of eight characters.
INLINE = [(0, EXACT, Design(slots=2000, record_bucket=76)), (1, EXACT, Design(slots=2000, record_bucket=76, inline_word=8))]


@query(f"WITH {U}, {sqltext.grid(INLINE)}, {BUILT}, {sqltext.levels()} SELECT design_id, rcap AS records_a_bucket, n_buckets, bytes FROM lv JOIN grid USING (design_id) WHERE level = 'intermediate'")
def inline_word_space(spark, sf_dir):
    """Intermediate level with word pointers against stored words."""
    grid = measures.grid_of(spark, INLINE)
    levels = measures.footprint(measures.structures(Archive.of(spark, sf_dir).units, grid), grid).where("level = 'intermediate'")
    return levels.join(F.broadcast(grid.select("design_id", F.col("rcap").alias("records_a_bucket"))), "design_id").select("design_id", "records_a_bucket", "n_buckets", "bytes")
