"""The analytical model: space, false drops, page reads and insertions of every method.

Everything is a column expression over rows of designs joined with a collection's
parameters, so a grid of any size is one narrow job. An expected chain length is a sum
over the binomial distribution of words to slots, made by one ``aggregate`` over the
word counts that matter, in logarithms. Ratios stay integers (``pairs`` over ``V``), so
ceilings don't depend on rounding.

Designs have the columns ``design_id method width slots code_bits posting_bucket
record_bucket pointer page byte_bits``; collections ``n_units pairs vocabulary
mean_bytes``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from slicetext.plans.design import DOUBLE, EXACT, ROWS, SINGLE, SLICES

LONGS = ("width", "slots", "code_bits", "posting_bucket", "record_bucket", "pointer", "page", "byte_bits")
DESIGN_SCHEMA = "design_id int, method string, " + ", ".join(f"{c} long" for c in LONGS)
DEFAULTS = {"width": 1, "slots": 1, "code_bits": 0, "posting_bucket": 68, "record_bucket": 24, "pointer": 4, "page": 1024, "byte_bits": 8}

#: The published collections: number of units, distinct non-common words in each, vocabulary, bytes of each.
SMALL = {"n_units": 2784, "pairs": 2784 * 58, "vocabulary": 7765, "mean_bytes": 1024.0}
LARGE = {"n_units": 8300, "pairs": 8300 * 1000, "vocabulary": 100_000, "mean_bytes": 30_720.0}
COLLECTION_SCHEMA = "n_units long, pairs long, vocabulary long, mean_bytes double"


def designs(spark: SparkSession, rows: list[dict]) -> DataFrame:
    """A frame of designs from their settings; what isn't given is at its default."""
    full = [DEFAULTS | r | {"design_id": r.get("design_id", i)} for i, r in enumerate(rows)]
    return spark.createDataFrame([tuple(r[c] for c in ("design_id", "method", *LONGS)) for r in full], DESIGN_SCHEMA)


def collection(spark: SparkSession, values: dict) -> DataFrame:
    return spark.createDataFrame([tuple(values[c] for c in ("n_units", "pairs", "vocabulary", "mean_bytes"))], COLLECTION_SCHEMA)


def up(a: Column, b: Column) -> Column:
    """Integer ceiling of ``a / b``."""
    return F.call_function("div", a + b - 1, b)


def _log_first(v: Column, s: Column) -> Column:
    return v * F.log1p(-1.0 / s)


def _log_step(v: Column, s: Column, w: Column) -> Column:
    """What the logarithm of the binomial chance grows by from ``w`` to ``w + 1`` words."""
    return F.when(w < v, F.ln((v - w) / ((w + 1).cast("double") * (s - 1)))).otherwise(F.lit(-1e308))


def _most(v: Column, s: Column) -> Column:
    """Words in a slot beyond which chances are below 1e-15 of the whole."""
    mean = v / s
    return F.least(v, F.ceil(mean + 12 * F.sqrt(mean) + 40).cast("long"))


def binomial_terms(v: Column, s: Column) -> Column:
    """Array of ``(w, p)``: the chances that ``w`` of ``v`` words reach one of ``s`` slots."""
    none = F.array().cast("array<struct<w:bigint,p:double>>")
    start = F.struct(_log_first(v, s).alias("log"), none.alias("terms"))
    step = lambda a, w: F.struct((a["log"] + _log_step(v, s, w)).alias("log"), F.concat(a["terms"], F.array(F.struct(w.alias("w"), F.exp(a["log"]).alias("p")))).alias("terms"))
    return F.when(s == 1, F.array(F.struct(v.alias("w"), F.lit(1.0).alias("p")))).otherwise(F.aggregate(F.sequence(F.lit(0).cast("long"), _most(v, s)), start, step, lambda a: a["terms"]))


def expected_chain(v: Column, s: Column, num: Column, den: Column, shift: int = 0) -> Column:
    """Mean of ``ceil((w + shift) * num / den)`` over the words ``w`` of a slot."""
    length = lambda w: up((w + shift) * num, den).cast("double")
    start = F.struct(_log_first(v, s).alias("log"), F.lit(0.0).alias("mean"))
    step = lambda a, w: F.struct((a["log"] + _log_step(v, s, w)).alias("log"), (a["mean"] + F.exp(a["log"]) * length(w)).alias("mean"))
    return F.when(s == 1, length(v)).otherwise(F.aggregate(F.sequence(F.lit(0).cast("long"), _most(v, s)), start, step, lambda a: a["mean"]))


def false_drop_hashed(vocab: Column, s: Column) -> Column:
    """Chance that one of ``vocab`` words reaches a given one of ``s`` slots."""
    return -F.expm1(vocab * F.log1p(-1.0 / s))


def false_drop_superimposed(width: Column, vocab: Column) -> Column:
    return F.pow(F.lit(0.5), width * F.ln(F.lit(2.0)) / vocab)


def pointer_fits(text_bytes: Column, pointer: Column) -> Column:
    """Whether a pointer of so many bytes reaches every byte of the text."""
    return text_bytes <= F.pow(F.lit(2.0), 8 * pointer)


def predict(grid: DataFrame) -> DataFrame:
    """``grid`` with false drops, space, reads and insertions of each design on its collection."""
    c = F.col
    n, v, s, p, page, b = c("n_units"), c("vocabulary"), c("slots"), c("pointer"), c("page"), c("byte_bits")
    joint = s * F.pow(F.lit(2), c("code_bits")).cast("long")
    num, den = c("pairs") * p, v * (c("posting_bucket") - p)
    room = (c("record_bucket") - p) * b
    record = F.when(c("method") == EXACT, 2 * p * b + c("code_bits")).otherwise(p * b + c("code_bits"))
    mean_units, vocab = c("pairs") / v, c("pairs") / n

    made = grid.withColumns({"mean_units": mean_units, "mean_vocab": vocab})
    made = made.withColumn("m", F.when(c("method").isin(ROWS, SLICES), c("width") * F.ln(F.lit(2.0)) / c("mean_vocab")).otherwise(F.lit(1.0)))
    one = c("method") == SINGLE
    two = c("method") == DOUBLE
    three = c("method") == EXACT
    made = made.withColumns({
        "chain": F.when(one, expected_chain(v, s, num, den)).when(two, expected_chain(v, joint, num, den)),
        "chain_hit": F.when(one, expected_chain(v - 1, s, num, den, 1)).when(two, expected_chain(v - 1, joint, num, den, 1)).when(three, up(num, den).cast("double")),
        "inner": F.when(two | three, expected_chain(v, s, record, room)),
        "inner_hit": F.when(two | three, expected_chain(v - 1, s, record, room, 1)),
    })
    matrix, table = up(c("width") * n, page * b), up(n * p, page)
    made = made.withColumn("false_drop", F.when(c("method").isin(ROWS, SLICES), false_drop_superimposed(c("width"), c("mean_vocab"))).when(one, false_drop_hashed(c("mean_vocab"), s)).when(two, false_drop_hashed(c("mean_vocab"), joint)).otherwise(F.lit(0.0)))
    head = up(s * p, page)
    drops = c("false_drop")
    found = drops * (n - c("mean_units")) + c("mean_units")
    scanned = F.when(c("method") == ROWS, matrix.cast("double")).otherwise(up(n, page * b) * c("m"))
    made = made.withColumns({
        "space_pages": F.when(c("method").isin(ROWS, SLICES), (matrix + table).cast("double"))
        .when(one, head + s * c("chain") * c("posting_bucket") / page)
        .when(two, head + s * c("inner") * c("record_bucket") / page + joint * c("chain") * c("posting_bucket") / page)
        .otherwise(head + s * c("inner") * c("record_bucket") / page + v * c("chain_hit") * c("posting_bucket") / page),
        "index_miss": F.when(c("method").isin(ROWS, SLICES), scanned + drops * n).when(one, 1 + c("chain")).when(two, 1 + c("inner") + c("chain")).otherwise(1 + c("inner") + v / joint),
        "index_hit": F.when(c("method").isin(ROWS, SLICES), scanned + found).when(one, 1 + c("chain_hit")).when(two, 1 + (1 + c("inner_hit")) / 2 + c("chain_hit"))
        .otherwise(1 + (1 + c("inner_hit")) / 2 + 0.5 * (v - 1) / joint + 1 + c("chain_hit")),
    })
    return made.withColumns({
        "space_pct": 100 * c("space_pages") * page / (n * c("mean_bytes")),
        "total_hit": c("index_hit") + found * c("mean_bytes") / page,
        "total_miss": c("index_miss") + drops * n * c("mean_bytes") / page,
        "insert": F.when(c("method") == ROWS, 1 + up(c("width"), page * b).cast("double")).when(c("method") == SLICES, 1 + c("width") / 2).otherwise(c("mean_vocab") * (c("index_hit") + 1)),
        "insert_all": F.when(c("method") == SLICES, c("width").cast("double")),
    })


MEASURES = ("false_drop", "space_pages", "space_pct", "index_hit", "index_miss", "total_hit", "total_miss", "insert")


def approximations(grid: DataFrame) -> DataFrame:
    """Simpler formulas beside the exact ones: D/S for false drops, Poisson for words in a slot."""
    c = F.col
    v, s = c("vocabulary"), c("slots")
    num, den = c("pairs") * c("pointer"), v * (c("posting_bucket") - c("pointer"))
    load = v / s
    start = F.struct((-load).alias("log"), F.lit(0.0).alias("mean"))
    step = lambda a, w: F.struct((a["log"] + F.ln(load / (w + 1))).alias("log"), (a["mean"] + F.exp(a["log"]) * up(w * num, den)).alias("mean"))
    poisson = F.aggregate(F.sequence(F.lit(0).cast("long"), _most(v, s)), start, step, lambda a: a["mean"])
    return grid.withColumns({
        "false_drop": false_drop_hashed(c("pairs") / c("n_units"), s), "false_drop_ratio": c("pairs") / c("n_units") / s,
        "chain": expected_chain(v, s, num, den), "chain_poisson": poisson,
    })


# --- the design problem ------------------------------------------------------------


def frontier(predicted: DataFrame, by: str = "total_hit") -> DataFrame:
    """Designs of each method that no design of the method with less space beats."""
    order = Window.partitionBy("method").orderBy("space_pages", by, "design_id").rowsBetween(Window.unboundedPreceding, -1)
    best = F.min(by).over(order)
    return predicted.withColumn("best_before", best).where(F.col("best_before").isNull() | (F.col(by) < F.col("best_before"))).drop("best_before")


def choose(predicted: DataFrame, max_space: float, max_insert: float | None = None, by: str = "total_hit") -> DataFrame:
    """The best design of each method within a space (and insertion) limit."""
    fits = predicted.where(F.col("space_pct") <= max_space)
    if max_insert is not None:
        fits = fits.where(F.col("insert") <= max_insert)
    order = Window.partitionBy("method").orderBy(by, "space_pages", "design_id")
    return fits.withColumn("place", F.row_number().over(order)).where("place = 1").drop("place")


def sweep(methods: dict[str, dict[str, list[int]]]) -> list[dict]:
    """All combinations of given settings, method by method."""
    from itertools import product

    rows = []
    for method, settings in methods.items():
        for values in product(*settings.values()):
            rows.append({"method": method, **dict(zip(settings, values, strict=True))})
    return rows
