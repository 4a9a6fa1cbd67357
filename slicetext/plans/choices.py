"""The design problem as named queries: predictions, frontiers, choices, worked figures."""

from __future__ import annotations

from math import sqrt

from pyspark.sql import functions as F

from slicetext.functions import hashing, text
from slicetext.operators import postings, signatures
from slicetext.plans import cost, sqltext
from slicetext.plans.archive import Archive
from slicetext.plans.design import DOUBLE, EXACT, ROWS, SINGLE, SLICES, Design
from slicetext.plans.experiments import ON, ORACLES, QUERIES, query, r6

#: Sweeps of each method for the small base (three-byte pointers, as published) and the large one.
SMALL_SWEEP = cost.sweep({
    ROWS: {"width": [600, 800, 956, 1000], "pointer": [3]},
    SLICES: {"width": [400, 600, 800, 956, 1000, 1200], "pointer": [3]},
    SINGLE: {"slots": [16_000, 24_000, 32_000, 40_000, 48_000, 64_000], "posting_bucket": [66], "pointer": [3]},
    DOUBLE: {"slots": [500, 1000, 2000, 4000], "code_bits": [8], "record_bucket": [24, 36], "posting_bucket": [66], "pointer": [3]},
    EXACT: {"slots": [500, 1000, 2000], "code_bits": [8], "record_bucket": [40, 76], "posting_bucket": [66], "pointer": [3]},
})
LARGE_SWEEP = cost.sweep({
    SLICES: {"width": [10_000, 15_000, 19_500, 25_000]},
    SINGLE: {"slots": [1_000_000, 2_000_000, 3_000_000, 4_000_000], "posting_bucket": [68, 336]},
    DOUBLE: {"slots": [16_000, 32_000, 64_000], "code_bits": [8], "record_bucket": [24, 50], "posting_bucket": [68, 336]},
    EXACT: {"slots": [4000, 8000, 16_000], "code_bits": [8], "record_bucket": [96, 192], "posting_bucket": [68, 336]},
})
#: The settings at which the model meets the published figures of the small base.
POINTS = [
    {"method": SLICES, "width": 956, "pointer": 3}, {"method": ROWS, "width": 956, "pointer": 3}, {"method": SINGLE, "slots": 32_000, "posting_bucket": 66, "pointer": 3},
    {"method": SINGLE, "slots": 48_000, "posting_bucket": 66, "pointer": 3}, {"method": DOUBLE, "slots": 4000, "code_bits": 8, "record_bucket": 24, "posting_bucket": 66, "pointer": 3},
    {"method": EXACT, "slots": 1000, "code_bits": 8, "record_bucket": 76, "posting_bucket": 66, "pointer": 3},
]
#: Bucket sizes, record buckets and code bits, which the published experiment left untuned.
TUNING = cost.sweep({
    SINGLE: {"slots": [32_000], "posting_bucket": [12, 20, 36, 68, 132]},
    DOUBLE: {"slots": [2000], "code_bits": [2, 4, 8, 12], "record_bucket": [14, 24, 44], "posting_bucket": [20, 68]},
    EXACT: {"slots": [2000], "code_bits": [2, 4, 8, 12], "record_bucket": [22, 40, 76], "posting_bucket": [20, 68]},
})
#: Bytes of a collection of the same kind of text as the given one, with six-byte pointers.
HUGE = 100_000_000_000_000


def pick(digits: int = 6) -> str:
    return "design_id, method, width, slots, code_bits, posting_bucket, record_bucket, " + ", ".join(f"round({m}, {digits}) AS {m}" for m in cost.MEASURES)


#: Three places: sums over hundreds of words a slot differ in the last ones from engine to engine.
PICK, PLACES = pick(3), 3


def picked(frame, digits: int = 3):
    return frame.select("design_id", "method", "width", "slots", "code_bits", "posting_bucket", "record_bucket", *(F.round(m, digits).alias(m) for m in cost.MEASURES))


def predicted(spark, rows, values):
    return cost.predict(cost.designs(spark, rows).crossJoin(F.broadcast(cost.collection(spark, values))))


def _sql(rows, width: int | None = 157) -> str:
    """The model of designs on the given documents, as blocks or (``width`` None) whole."""
    return f"WITH {sqltext.units(width)}, {sqltext.sizes()}, {sqltext.designs(rows)}, {ON}, {sqltext.model()}"


def here(spark, sf_dir, rows, **options):
    """The same by Spark: sizes of the given documents, then the model."""
    return predicted(spark, rows, Archive.of(spark, sf_dir, **options).size)


FRONTIER = f", f AS (SELECT *, min(total_hit) OVER (PARTITION BY method ORDER BY space_pages, total_hit, design_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS b FROM pred) SELECT {PICK} FROM f WHERE b IS NULL OR total_hit < b"


@query(_sql(SMALL_SWEEP) + f" SELECT {PICK} FROM pred")
def predict_small(spark, sf_dir):
    return picked(here(spark, sf_dir, SMALL_SWEEP))


@query(_sql(SMALL_SWEEP) + FRONTIER)
def frontier_small(spark, sf_dir):
    return picked(cost.frontier(here(spark, sf_dir, SMALL_SWEEP)))


@query(_sql(LARGE_SWEEP, None) + FRONTIER)
def frontier_large(spark, sf_dir):
    """The designs of the large base, whose units are whole texts."""
    return picked(cost.frontier(here(spark, sf_dir, LARGE_SWEEP, width=None)))


@query(_sql(POINTS) + f" SELECT {PICK}, round(total_hit / found, 3) AS per_unit FROM pred")
def published_points(spark, sf_dir):
    """Reads in total and for each qualifying unit of the published settings on the given documents (on the published base: tests)."""
    found = here(spark, sf_dir, POINTS)
    units = F.col("false_drop") * (F.col("n_units") - F.col("mean_units")) + F.col("mean_units")
    return found.select(*picked(found).columns[:7], *(F.round(m, PLACES).alias(m) for m in cost.MEASURES), F.round(F.col("total_hit") / units, PLACES).alias("per_unit"))


TUNING_SQL = _sql(TUNING) + f" SELECT {PICK} FROM pred"


@query(TUNING_SQL)
def tuning_sensitivity(spark, sf_dir):
    return picked(here(spark, sf_dir, TUNING))


@query(_sql(SMALL_SWEEP) + f", c AS (SELECT *, row_number() OVER (PARTITION BY method ORDER BY total_hit, space_pages, design_id) AS place FROM pred WHERE space_pct <= 250 AND insert <= 600) SELECT {PICK} FROM c WHERE place = 1")
def choose_design(spark, sf_dir):
    """The best design of each method within 250 % of space and 600 accesses an insertion."""
    return picked(cost.choose(here(spark, sf_dir, SMALL_SWEEP), 250.0, 600.0))


@query(f"WITH {sqltext.units()}, {sqltext.sizes()}, {sqltext.designs(SMALL_SWEEP)}, des AS (SELECT dsg.*, coll.* FROM dsg, coll), {sqltext.model()}" + f", c AS (SELECT *, row_number() OVER (PARTITION BY method ORDER BY total_hit, space_pages, design_id) AS place FROM pred WHERE space_pct <= 250) SELECT {pick()} FROM c WHERE place = 1")
def choose_design_here(spark, sf_dir):
    """The same choice with the parameters of the given documents, whose long-tailed vocabulary needs more space."""
    values = Archive.of(spark, sf_dir).size
    return picked(cost.choose(predicted(spark, SMALL_SWEEP, values), 250.0), 6)


HUGE_ROWS = [{"design_id": 0, "method": SLICES, "width": 997, "slots": 400_000_000, "pointer": 6}, {"design_id": 1, "method": SINGLE, "slots": 400_000_000, "posting_bucket": 4096, "pointer": 6}, {"design_id": 2, "method": DOUBLE, "slots": 20_000_000, "code_bits": 8, "record_bucket": 48, "posting_bucket": 4096, "pointer": 6}]


GROWN = f"""k AS (SELECT {HUGE} // CAST((SELECT sum(strlen(array_to_string(words, ' ')) + 1) FROM unit) AS BIGINT) AS k),
des AS (SELECT dsg.*, n_units * k AS n_units, pairs * k AS pairs, CAST(floor(vocabulary * sqrt(k::DOUBLE)) AS BIGINT) AS vocabulary, mean_bytes FROM dsg, coll, k)"""


@query(_sql(HUGE_ROWS).replace(ON, GROWN) + " SELECT design_id, method, round(space_pct, 2) AS space_pct, round(index_hit, 2) AS index_hit, round(index_miss, 2) AS index_miss FROM pred")
def extrapolate_huge(spark, sf_dir):
    """The model at 100 TB of text like the given documents: as many units and pairs a byte, a vocabulary that grows with the root of the text (our assumption)."""
    n = Archive.of(spark, sf_dir).size
    k = HUGE // n["text_bytes"]
    grown = {"n_units": n["n_units"] * k, "pairs": n["pairs"] * k, "vocabulary": int(n["vocabulary"] * sqrt(k)), "mean_bytes": n["mean_bytes"]}
    return predicted(spark, HUGE_ROWS, grown).select("design_id", "method", *(F.round(c, 2).alias(c) for c in ("space_pct", "index_hit", "index_miss")))


APPROXIMATED = cost.sweep({SINGLE: {"slots": [4000, 8000, 16_000, 32_000, 64_000, 128_000]}})


@query(_sql(APPROXIMATED).replace(f", {sqltext.model()}", "") + f""", e AS (SELECT *, 1 - pow(1 - 1.0 / slots::DOUBLE, pairs / n_units) AS fd, pairs / n_units / slots AS ratio,
  {sqltext.chain('vocabulary', 'slots', '(pairs * pointer)', '(vocabulary * (posting_bucket - pointer))')} AS chain,
  (SELECT sum(exp(-vocabulary / slots + w * ln(vocabulary / slots) - lgamma(w + 1.0)) * ((w * pairs * pointer + vocabulary * (posting_bucket - pointer) - 1) // (vocabulary * (posting_bucket - pointer)))) FROM (SELECT unnest(range(0, ceil(vocabulary / slots + 12 * sqrt(vocabulary / slots) + 40)::BIGINT + 1)) AS w)) AS poisson FROM des)
SELECT slots, round(fd, 6) AS false_drop, round(ratio, 6) AS false_drop_ratio, round(chain, 4) AS chain, round(poisson, 4) AS chain_poisson FROM e""")
def approximate_formulas(spark, sf_dir):
    grid = cost.designs(spark, APPROXIMATED).crossJoin(F.broadcast(cost.collection(spark, Archive.of(spark, sf_dir).size)))
    return cost.approximations(grid).select("slots", r6("false_drop").alias("false_drop"), r6("false_drop_ratio").alias("false_drop_ratio"), F.round("chain", 4).alias("chain"), F.round("chain_poisson", 4).alias("chain_poisson"))


@query(f"WITH {sqltext.units()}, b AS (SELECT CAST(sum(strlen(array_to_string(words, ' ')) + 1) AS BIGINT) AS text_bytes FROM unit) SELECT CAST(p AS BIGINT) AS pointer, text_bytes, text_bytes <= pow(2.0, 8 * p) AS fits FROM b, (SELECT unnest([2, 3, 4, 5, 6]) AS p)")
def pointer_widths(spark, sf_dir):
    """Which pointer widths reach all of the text file."""
    size = Archive.of(spark, sf_dir).units
    total = size.agg(F.sum(text.byte_length(F.col("words"))).cast("long").alias("text_bytes"))
    widths = total.select(F.explode(F.array(*(F.lit(p).cast("long") for p in (2, 3, 4, 5, 6)))).alias("pointer"), "text_bytes")
    return widths.withColumn("fits", cost.pointer_fits(F.col("text_bytes"), F.col("pointer")))


@query(f"""WITH {sqltext.units()}, b AS (SELECT CAST(sum(strlen(array_to_string(words, ' ')) + 1) AS BIGINT) AS n FROM unit)
SELECT width, CAST(floor(n * 0.1::DOUBLE) AS BIGINT) AS total_bytes, n * 0.1::DOUBLE / width AS bytes_each FROM b, (SELECT unnest([1000::BIGINT, 600]) AS width)""")
def preallocation(spark, sf_dir):
    """Room for each bit file where the index takes a tenth of a disk as large as the text file."""
    archive = Archive.of(spark, sf_dir)
    n = archive.split.agg(F.sum(text.byte_length(F.col("words"))).cast("long")).first()[0]
    rows = [(w, *signatures.preallocation(w, n, 0.1)) for w in (1000, 600)]
    return spark.createDataFrame(rows, "width long, total_bytes long, bytes_each double")


@query(f"""WITH {sqltext.units()}, w AS (SELECT word FROM (SELECT DISTINCT word FROM vw) ORDER BY md5(word), word LIMIT 1), l AS (SELECT unit_id, CAST(strlen(array_to_string(words, ' ')) + 1 AS BIGINT) AS n FROM unit),
o AS (SELECT unit_id, CAST(sum(n) OVER (ORDER BY unit_id) - n AS BIGINT) AS byte_off FROM l), f AS (SELECT byte_off FROM o WHERE unit_id IN (SELECT unit_id FROM vw JOIN w USING (word)))
SELECT 'single' AS method, 30::BIGINT AS slot, NULL::BIGINT AS code, byte_off FROM f UNION ALL SELECT 'double', 30, 3, byte_off FROM f""")
def worked_example(spark, sf_dir):
    """A word hashed to slot 30 and code 011, from the bytes of the text file where its units stand through both structures and back.

    The word is the first of the query set. The published example's own word and byte are in the tests.
    """
    archive = Archive.of(spark, sf_dir)
    word = archive.hits.where("query_id = 0").first()["word"]
    placed = text.text_file(archive.split).select("unit_id", "byte_off")
    units = archive.units.where(F.array_contains("vocab", word)).select("unit_id", "vocab").join(placed, "unit_id").select(F.col("byte_off").alias("unit_id"), "vocab")
    return example(spark, units, word)


def example(spark, units, word: str):
    """``word`` alone, placed at slot 30 and code 011, in both structures over ``units``, and looked up there."""
    place = lambda w: hashing.fixed(w, {word: 30}).cast("long")
    code = lambda w: hashing.fixed(w, {word: 0b011}).cast("long")
    design = Design(slots=64, code_bits=3)
    one = postings.buckets(postings.single_pairs(units, design, place).where("slot IS NOT NULL"), ["slot"], design.bucket_capacity)
    two = units.select("unit_id", F.explode(F.transform("vocab", lambda w: F.struct(place(w).alias("slot"), code(w).alias("code")))).alias("x")).select("x.slot", "x.code", "unit_id").where("slot IS NOT NULL")
    two = postings.buckets(two, ["slot", "code"], design.bucket_capacity)
    asked = spark.createDataFrame([(word,)], "word string").select(place(F.col("word")).alias("slot"), code(F.col("word")).alias("code"))
    first = one.join(F.broadcast(asked), "slot").select(F.lit("single").alias("method"), "slot", F.lit(None).cast("long").alias("code"), F.explode("ptrs").alias("byte_off"))
    second = two.join(F.broadcast(asked), ["slot", "code"]).select(F.lit("double").alias("method"), "slot", "code", F.explode("ptrs").alias("byte_off"))
    return first.unionByName(second)


__all__ = ["ORACLES", "QUERIES"]
