"""Preference formatting: one prompt and two masked completions from two conversations.

The longest run of leading turns (role and text) that the chosen and the rejected
conversation share is rendered once as the prompt; what follows in each is its
completion, with the character spans of assistant turns, the only ones to be trained
on. Everything is built-in expressions over arrays of turns: one conversation is one
value, as its completion is, and pairs are given, so no group of conversations is
gathered.

The given tables hold no judged pairs. The query makes some: conversations 2i and 2i + 1
are neighbours, and each is preferred to itself with the last assistant turn answered as
the neighbour's last assistant turn is (and nothing after it). Both are gathered by one
shuffle on the neighbours' number, whose groups are two conversations each.

What a text says can't pass for a mark: in texts a backslash is put between ``<`` (and
backslashes that follow it) and ``|``, one more than was there, so it can be taken out
again; characters of a role other than letters, digits and ``_ . -`` become ``_``.

Defined cases: a null role is a user's, a null text is empty; turns with equal numbers
are ordered by role and text; repeated turn rows are turns each; if one conversation is
a prefix of the other its completion is empty, and both are if they are equal; a pair
whose conversations aren't both there is left out (in the query: one without a
neighbour, or where one of the two has no assistant turn), as are turns without a
conversation id; null turn numbers come first; turns of any length and number are
rendered whole; extra columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OPEN, CLOSE, END = "<|", "|>\n", "<|end|>\n"
TRAINED = "assistant"


def gathered(turns: DataFrame, key: str = "conv_id") -> DataFrame:
    """``(conv, said)``: each conversation's turns in order."""
    turn = F.struct("turn", F.coalesce("role", F.lit("user")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    ordered = F.transform(F.sort_array(F.collect_list(turn)), lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text")))
    return turns.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("conv")).agg(ordered.alias("said"))


def shared(one: Column, other: Column) -> Column:
    """How many leading turns two conversations share."""
    most = F.least(F.size(one), F.size(other))
    same = F.transform(F.sequence(F.lit(1), F.greatest(most, F.lit(1))), lambda i: (i <= most) & F.coalesce(F.try_element_at(one, i) == F.try_element_at(other, i), F.lit(False)))
    differs = F.array_position(same, False)
    return F.when(differs == 0, F.size(same).cast("long")).otherwise(differs - 1).cast("int")


def safe(turns: Column) -> Column:
    """Turns whose texts and roles can't be read as marks, with whether each is trained on."""
    return F.transform(turns, lambda t: F.struct(F.regexp_replace(t["role"], "[^A-Za-z0-9_.-]", "_").alias("role"), F.regexp_replace(t["text"], r"<(\\*)\|", r"<\\$1|").alias("text"), (t["role"] == TRAINED).alias("own")))


def rendered(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit(OPEN), t["role"], F.lit(CLOSE), t["text"], F.lit(END))), "")


def spans(turns: Column) -> Column:
    """Start and length, in characters of the rendering, of each trained turn's text and end mark."""
    def add(state: Column, turn: Column) -> Column:
        start = state["at"] + F.length(turn["role"]) + len(OPEN) + len(CLOSE)
        size = F.length(turn["text"]) + len(END)
        own = F.when(turn["own"], F.array(F.struct(start.alias("start"), size.alias("length")))).otherwise(F.array().cast("array<struct<start:int,length:int>>"))
        return F.struct((start + size).alias("at"), F.concat(state["spans"], own).alias("spans"))

    none = F.array().cast("array<struct<start:int,length:int>>")
    return F.aggregate(turns, F.struct(F.lit(0).alias("at"), none.alias("spans")), add, lambda s: s["spans"])


def paired(both: DataFrame) -> DataFrame:
    """``both`` with its conversations ``c`` and ``r`` replaced by prompt, completions and spans."""
    both = both.withColumn("prompt_turns", shared(F.col("c"), F.col("r"))).withColumns({"c": safe(F.col("c")), "r": safe(F.col("r"))})
    rest = lambda x: F.slice(x, F.col("prompt_turns") + 1, F.greatest(F.size(x) - F.col("prompt_turns"), F.lit(0)))
    cut = both.withColumn("p", F.slice("c", F.lit(1), F.col("prompt_turns"))).withColumns({"c": rest("c"), "r": rest("r")})
    sides = {"prompt": rendered(F.col("p")), "chosen": rendered(F.col("c")), "rejected": rendered(F.col("r")), "chosen_spans": spans(F.col("c")), "rejected_spans": spans(F.col("r"))}
    return cut.withColumns(sides).drop("p", "c", "r")


def formatted(turns: DataFrame, pairs: DataFrame, key: str = "conv_id") -> DataFrame:
    """``(pair_id, chosen_id, rejected_id, prompt_turns, prompt, chosen, rejected, chosen_spans, rejected_spans)``
    for ``pairs(pair_id, chosen_id, rejected_id)``."""
    said = gathered(turns, key)
    both = pairs.join(said.select(F.col("conv").alias("chosen_id"), F.col("said").alias("c")), "chosen_id").join(said.select(F.col("conv").alias("rejected_id"), F.col("said").alias("r")), "rejected_id")
    return paired(both.select("pair_id", "chosen_id", "rejected_id", "c", "r"))


def answered_otherwise(turns: DataFrame, key: str = "conv_id") -> DataFrame:
    """``(pair_id, chosen_id, answer_id, c, r)``: each conversation, and itself with its neighbour's last answer."""
    turn = F.struct(F.col(key).cast("long").alias("conv"), "turn", F.coalesce("role", F.lit("user")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    two = turns.where(F.col(key).isNotNull()).groupBy(F.shiftright(F.col(key).cast("long"), 1).alias("i")).agg(F.sort_array(F.collect_list(turn)).alias("all"))
    of = lambda side: F.transform(F.filter("all", lambda t: F.pmod(t["conv"], F.lit(2)) == side), lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text")))
    last = lambda x: F.array_max(F.transform(x, lambda t, i: F.when(t["role"] == TRAINED, i + 1)))
    two = two.select("i", of(0).alias("s0"), of(1).alias("s1"))
    two = two.select("*", last("s0").alias("n0"), last("s1").alias("n1")).where("n0 is not null and n1 is not null")
    side = lambda a, b: F.struct((2 * F.col("i") + a).alias("pair_id"), (2 * F.col("i") + a).alias("chosen_id"), (2 * F.col("i") + b).alias("answer_id"), F.col(f"s{a}").alias("c"), F.concat(F.slice(f"s{a}", F.lit(1), F.col(f"n{a}") - 1), F.slice(f"s{b}", F.col(f"n{b}"), F.lit(1))).alias("r"))
    return two.select(F.explode(F.array(side(0, 1), side(1, 0))).alias("x")).select("x.*")


def op5_preference_pairs(spark, sf_dir: str) -> DataFrame:
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    joined = lambda c: F.array_join(F.transform(c, lambda s: F.concat(s["start"].cast("string"), F.lit(":"), s["length"].cast("string"))), ",")
    found = paired(answered_otherwise(turns))
    return found.withColumns({c: joined(F.col(c)) for c in ("chosen_spans", "rejected_spans")})


#: The same by turns as rows, for the SQL check.
OP5_SQL = r"""
WITH t AS (
  SELECT conv_id, coalesce(role, 'user') AS role, coalesce(text, '') AS text,
         row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, coalesce(role, 'user'), coalesce(text, '')) AS pos
  FROM conversations WHERE conv_id IS NOT NULL
), answer AS (SELECT conv_id, max(pos) AS at FROM t WHERE role = 'assistant' GROUP BY conv_id
), pair AS (
  SELECT a.conv_id AS chosen_id, b.conv_id AS answer_id, a.at, b.at AS other_at
  FROM answer a JOIN answer b ON b.conv_id = CASE WHEN a.conv_id % 2 = 0 THEN a.conv_id + 1 ELSE a.conv_id - 1 END
), side AS (
  SELECT p.chosen_id, p.answer_id, TRUE AS preferred, t.pos, t.role, t.text FROM pair p JOIN t ON t.conv_id = p.chosen_id
  UNION ALL
  SELECT p.chosen_id, p.answer_id, FALSE, t.pos, t.role, t.text FROM pair p JOIN t ON t.conv_id = p.chosen_id AND t.pos < p.at
  UNION ALL
  SELECT p.chosen_id, p.answer_id, FALSE, p.at, t.role, t.text FROM pair p JOIN t ON t.conv_id = p.answer_id AND t.pos = p.other_at
), size AS (SELECT chosen_id, preferred, count(*) AS n FROM side GROUP BY chosen_id, preferred
), common AS (
  SELECT a.chosen_id, any_value(a.answer_id) AS answer_id,
         CAST(coalesce(min(CASE WHEN a.role <> b.role OR a.text <> b.text THEN a.pos END) - 1, min(least(x.n, y.n))) AS INTEGER) AS prompt_turns
  FROM side a JOIN side b ON a.preferred AND NOT b.preferred AND b.chosen_id = a.chosen_id AND b.pos = a.pos
  JOIN size x ON x.chosen_id = a.chosen_id AND x.preferred JOIN size y ON y.chosen_id = a.chosen_id AND NOT y.preferred
  GROUP BY a.chosen_id
), said AS (
  SELECT s.chosen_id, s.preferred, s.pos, s.pos <= c.prompt_turns AS early, s.role,
         '<|' || regexp_replace(s.role, '[^A-Za-z0-9_.-]', '_', 'g') || '|>' || chr(10) AS head,
         regexp_replace(s.text, '<(\\*)\|', '<\\\1|', 'g') || '<|end|>' || chr(10) AS body
  FROM common c JOIN side s ON s.chosen_id = c.chosen_id
), placed AS (
  SELECT *, coalesce(sum(length(head) + length(body)) OVER (PARTITION BY chosen_id, preferred, early ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + length(head) AS start
  FROM said
)
SELECT c.chosen_id AS pair_id, c.chosen_id, c.answer_id, c.prompt_turns,
  coalesce(string_agg(p.head || p.body, '' ORDER BY p.pos) FILTER (p.early AND p.preferred), '') AS prompt,
  coalesce(string_agg(p.head || p.body, '' ORDER BY p.pos) FILTER (NOT p.early AND p.preferred), '') AS chosen,
  coalesce(string_agg(p.head || p.body, '' ORDER BY p.pos) FILTER (NOT p.early AND NOT p.preferred), '') AS rejected,
  coalesce(string_agg(CAST(p.start AS BIGINT) || ':' || length(p.body), ',' ORDER BY p.pos) FILTER (NOT p.early AND p.preferred AND p.role = 'assistant'), '') AS chosen_spans,
  coalesce(string_agg(CAST(p.start AS BIGINT) || ':' || length(p.body), ',' ORDER BY p.pos) FILTER (NOT p.early AND NOT p.preferred AND p.role = 'assistant'), '') AS rejected_spans
FROM common c JOIN placed p ON p.chosen_id = c.chosen_id
GROUP BY c.chosen_id, c.answer_id, c.prompt_turns
"""
