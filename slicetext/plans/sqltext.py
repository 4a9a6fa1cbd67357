"""Building blocks of the SQL that checks the queries, for DuckDB."""

from __future__ import annotations

from slicetext.plans.design import DOUBLE, EXACT, SINGLE, Design


def digits(word: str, start: int, n: int) -> str:
    return f"('0x' || substr(md5({word}), {start}, {n}))::BIGINT"


def slot(word: str, n: str | int) -> str:
    return f"({digits(word, 1, 8)} % {n})"


def code(word: str, bits: str | int) -> str:
    return f"({digits(word, 9, 8)} % {1 << bits if isinstance(bits, int) else f'(1::BIGINT << {bits})'})"


def position(word: str, width: int, i: str) -> str:
    return f"(({digits(word, 17, 8)} % {width} + {i} * ({digits(word, 25, 8)} % {max(1, width - 1)} + 1)) % {width})"


def words_of(text: str) -> str:
    return f"list_filter(regexp_split_to_array(lower({text}), '[^\\p{{L}}\\p{{N}}]+'), lambda w: w <> '')"


def units(width: int | None = 157, table: str = "documents", key: str = "doc_id", text: str = "text", stops: int = 150) -> str:
    """CTEs ``tok``, ``stop``, ``unit(unit_id, doc_id, block_no, words)`` and ``vw(unit_id, word)``."""
    cut = (
        f"""SELECT doc_id * 1048576 + b AS unit_id, doc_id, b AS block_no, words[b * {width} + 1 : (b + 1) * {width}] AS words
  FROM (SELECT doc_id, words, unnest(range(0, (len(words) + {width} - 1) // {width})) AS b FROM tok)"""
        if width
        else "SELECT doc_id AS unit_id, doc_id, 0 AS block_no, words FROM tok"
    )
    return f"""tok AS (SELECT {key} AS doc_id, {words_of(f"coalesce({text}, '')")} AS words FROM {table}),
tf AS (SELECT word, count(*) AS tf FROM (SELECT unnest(words) AS word FROM tok) GROUP BY word),
stop AS (SELECT word, tf FROM tf ORDER BY tf DESC, word LIMIT {stops}),
unit AS ({cut}),
vw AS (SELECT DISTINCT unit_id, word FROM (SELECT unit_id, unnest(words) AS word FROM unit) WHERE word NOT IN (SELECT word FROM stop))"""


def sizes() -> str:
    """CTE ``coll`` with the collection's parameters, of one row."""
    return """coll AS (SELECT (SELECT count(*) FROM unit) AS n_units, (SELECT count(*) FROM vw) AS pairs, (SELECT count(DISTINCT word) FROM vw) AS vocabulary,
  (SELECT avg(strlen(array_to_string(words, ' ')) + 1) FROM unit) AS mean_bytes)"""


def queries(n: int = 1000) -> str:
    """CTE ``q(query_id, word, kind)``: hits by hash, then misses by hash."""
    return f"""other AS (SELECT DISTINCT word FROM (SELECT unnest({words_of("coalesce(text, '')")}) AS word FROM conversations)),
q AS (
  SELECT row_number() OVER (ORDER BY md5(word), word) - 1 AS query_id, word, 'hit' AS kind FROM (SELECT DISTINCT word FROM vw) QUALIFY query_id < {n}
  UNION ALL
  SELECT row_number() OVER (ORDER BY md5(word), word) - 1 + 1000 AS query_id, word, 'miss' AS kind FROM (SELECT word FROM other WHERE word NOT IN (SELECT word FROM tf)) QUALIFY query_id < 1000 + {n}
)"""


def grid(designs: list[tuple[int, str, Design]]) -> str:
    rows = ", ".join(
        f"({i}::INTEGER, '{m}', {d.slots}::BIGINT, {d.code_bits}::BIGINT, {d.bucket_capacity}::BIGINT, {d.records_capacity(m == EXACT) if m != SINGLE else 1}::BIGINT, {d.posting_bucket}::BIGINT, {d.record_bucket}::BIGINT, {d.pointer}::BIGINT, {d.page}::BIGINT, {d.byte_bits}::BIGINT, {d.width}::BIGINT)"
        for i, m, d in designs
    )
    return f"grid(design_id, method, slots, code_bits, cap, rcap, posting_bucket, record_bucket, pointer, page, byte_bits, width) AS (VALUES {rows})"


def structures() -> str:
    """CTEs of every design's chains and records: ``one``, ``two``, ``three`` and ``inn``."""
    return f"""kw AS (SELECT g.*, v.unit_id, v.word, {slot('v.word', 'g.slots')} AS slot, {code('v.word', 'g.code_bits')} AS code FROM vw v, grid g),
p1 AS (SELECT design_id, slot, unit_id, any_value(cap) AS cap, count(*) AS n_words FROM kw WHERE method = '{SINGLE}' GROUP BY ALL),
one AS (SELECT design_id, slot, count(*) AS n, (count(*) + any_value(cap) - 1) // any_value(cap) AS chain FROM p1 GROUP BY design_id, slot),
p2 AS (SELECT DISTINCT design_id, slot, code, unit_id, cap, rcap FROM kw WHERE method = '{DOUBLE}'),
two AS (SELECT *, row_number() OVER (PARTITION BY design_id, slot ORDER BY first, code) - 1 AS record_no, record_no // rcap AS inner_no, (n + cap - 1) // cap AS chain
  FROM (SELECT design_id, slot, code, cap, rcap, count(*) AS n, min(unit_id) AS first FROM p2 GROUP BY ALL)),
f3 AS (SELECT v.word, count(*) AS n, min(v.unit_id) AS first FROM vw v GROUP BY v.word),
p3 AS (SELECT f.word, f.n, f.first, list_position(u.words, f.word) AS place FROM f3 f JOIN unit u ON u.unit_id = f.first),
three AS (SELECT *, row_number() OVER (PARTITION BY design_id, slot ORDER BY first, place) - 1 AS record_no, record_no // rcap AS inner_no, (n + cap - 1) // cap AS chain
  FROM (SELECT g.design_id, g.cap, g.rcap, p.*, {slot('p.word', 'g.slots')} AS slot, {code('p.word', 'g.code_bits')} AS code FROM p3 p, grid g WHERE g.method = '{EXACT}')),
inn AS (SELECT design_id, slot, max(inner_no) + 1 AS inn FROM (SELECT design_id, slot, inner_no FROM two UNION ALL SELECT design_id, slot, inner_no FROM three) GROUP BY design_id, slot)"""


def reads() -> str:
    """CTE ``r(design_id, method, query_id, kind, reads, candidates)``."""
    return f"""qk AS (SELECT g.design_id, g.method, q.query_id, q.word, q.kind, {slot('q.word', 'g.slots')} AS slot, {code('q.word', 'g.code_bits')} AS code FROM q, grid g),
r AS (
  SELECT k.design_id, k.method, k.query_id, k.kind, 1 + coalesce(o.chain, 0) AS reads, coalesce(o.n, 0) AS candidates
  FROM qk k LEFT JOIN one o ON o.design_id = k.design_id AND o.slot = k.slot WHERE k.method = '{SINGLE}'
  UNION ALL
  SELECT k.design_id, k.method, k.query_id, k.kind, 1 + CASE WHEN k.kind = 'miss' THEN coalesce(i.inn, 0) ELSE t.inner_no + 1 END + coalesce(t.chain, 0), coalesce(t.n, 0)
  FROM qk k LEFT JOIN two t ON t.design_id = k.design_id AND t.slot = k.slot AND t.code = k.code LEFT JOIN inn i ON i.design_id = k.design_id AND i.slot = k.slot WHERE k.method = '{DOUBLE}'
  UNION ALL
  SELECT k.design_id, k.method, k.query_id, k.kind,
    1 + CASE WHEN w.word IS NULL THEN coalesce(i.inn, 0) ELSE w.inner_no + 1 END
      + (SELECT count(*) FROM three t WHERE t.design_id = k.design_id AND t.slot = k.slot AND t.code = k.code AND (w.word IS NULL OR t.record_no <= w.record_no)) + coalesce(w.chain, 0), coalesce(w.n, 0)
  FROM qk k LEFT JOIN three w ON w.design_id = k.design_id AND w.word = k.word LEFT JOIN inn i ON i.design_id = k.design_id AND i.slot = k.slot WHERE k.method = '{EXACT}'
)"""


def levels() -> str:
    """CTE ``lv(design_id, method, level, n_buckets, bytes)``."""
    return """lv AS (
  SELECT design_id, method, 'directory' AS level, slots AS n_buckets, slots * pointer AS bytes FROM grid
  UNION ALL
  SELECT g.design_id, g.method, 'postings', CAST(sum(c.chain) AS BIGINT), CAST(sum(c.chain) * any_value(g.posting_bucket) AS BIGINT)
  FROM (SELECT design_id, chain FROM one UNION ALL SELECT design_id, chain FROM two UNION ALL SELECT design_id, chain FROM three) c JOIN grid g USING (design_id) GROUP BY g.design_id, g.method
  UNION ALL
  SELECT g.design_id, g.method, 'intermediate', CAST(sum(i.inn) AS BIGINT), CAST(sum(i.inn) * any_value(g.record_bucket) AS BIGINT) FROM inn i JOIN grid g USING (design_id) GROUP BY g.design_id, g.method
)"""


def space() -> str:
    return """sp AS (SELECT l.design_id, l.method, sum(CASE WHEN level = 'directory' THEN ceil(l.bytes / g.page) ELSE l.bytes / g.page END) AS space_pages
  FROM lv l JOIN grid g USING (design_id) GROUP BY l.design_id, l.method)"""


def inserts() -> str:
    return """was AS (
  SELECT design_id, sum(n_words * (2 + (before + cap - 1) // cap)) / (SELECT n_units FROM coll) AS as_was
  FROM (SELECT *, row_number() OVER (PARTITION BY design_id, slot ORDER BY unit_id) - 1 AS before FROM p1) GROUP BY design_id
  UNION ALL
  SELECT b.design_id, sum(b.n_words * (3 + t.inner_no + (b.before + b.cap - 1) // b.cap)) / (SELECT n_units FROM coll)
  FROM (SELECT *, row_number() OVER (PARTITION BY design_id, slot, code ORDER BY unit_id) - 1 AS before
    FROM (SELECT design_id, slot, code, unit_id, any_value(cap) AS cap, count(*) AS n_words FROM kw WHERE method = 'double' GROUP BY ALL)) b JOIN two t USING (design_id, slot, code) GROUP BY b.design_id
  UNION ALL
  SELECT k.design_id, sum(4 + t.inner_no + (k.before + t.cap - 1) // t.cap) / (SELECT n_units FROM coll)
  FROM (SELECT design_id, word, row_number() OVER (PARTITION BY design_id, word ORDER BY unit_id) - 1 AS before FROM kw WHERE method = 'exact_word') k JOIN three t USING (design_id, word) GROUP BY k.design_id
),
fin AS (
  SELECT p.design_id, sum(p.n_words * (2 + o.chain)) / (SELECT n_units FROM coll) AS final FROM p1 p JOIN one o USING (design_id, slot) GROUP BY p.design_id
  UNION ALL
  SELECT k.design_id, sum(3 + t.inner_no + t.chain) / (SELECT n_units FROM coll) FROM kw k JOIN two t USING (design_id, slot, code) GROUP BY k.design_id
  UNION ALL
  SELECT design_id, sum(n * (4 + inner_no + chain)) / (SELECT n_units FROM coll) FROM three GROUP BY design_id
),
ins AS (SELECT g.design_id, g.method, w.as_was, f.final FROM grid g JOIN fin f USING (design_id) LEFT JOIN was w USING (design_id))"""


def chain(v: str, s: str, num: str, den: str, shift: int = 0) -> str:
    """Expected chain by log-gamma: an independent form of the model's sum. ``s`` above 1."""
    return f"""(SELECT sum(exp(lgamma({v} + 1.0) - lgamma(w + 1.0) - lgamma({v} - w + 1.0) - w * ln({s}::DOUBLE) + ({v} - w) * ln(1 - 1.0 / {s}::DOUBLE)) * (((w + {shift}) * {num} + {den} - 1) // ({den})))
  FROM (SELECT unnest(range(0, least({v}, ceil({v} / {s} + 12 * sqrt({v} / {s}) + 40)::BIGINT) + 1)) AS w))"""


def model() -> str:
    """CTE ``pred``: the cost model over ``des`` (designs joined with a collection)."""
    joint = "(slots * (1::BIGINT << code_bits))"
    num, den = "(pairs * pointer)", "(vocabulary * (posting_bucket - pointer))"
    record = "(CASE WHEN method = 'exact_word' THEN 2 ELSE 1 END * pointer * byte_bits + code_bits)"
    room = "((record_bucket - pointer) * byte_bits)"
    up = lambda a, b: f"(({a} + {b} - 1) // ({b}))"
    return f"""d1 AS (SELECT *, pairs / vocabulary AS mean_units, pairs / n_units AS mean_vocab, {joint} AS joint FROM des),
d2 AS (SELECT *, CASE WHEN method IN ('rows', 'slices') THEN width * ln(2.0) / mean_vocab ELSE 1.0 END AS m,
  CASE method WHEN 'single' THEN {chain('vocabulary', 'slots', num, den)} WHEN 'double' THEN {chain('vocabulary', 'joint', num, den)} END AS chain,
  CASE method WHEN 'single' THEN {chain('(vocabulary - 1)', 'slots', num, den, 1)} WHEN 'double' THEN {chain('(vocabulary - 1)', 'joint', num, den, 1)} WHEN 'exact_word' THEN {up(num, den)} END AS chain_hit,
  CASE WHEN method IN ('double', 'exact_word') THEN {chain('vocabulary', 'slots', record, room)} END AS inn,
  CASE WHEN method IN ('double', 'exact_word') THEN {chain('(vocabulary - 1)', 'slots', record, room, 1)} END AS inn_hit,
  CASE method WHEN 'rows' THEN pow(0.5, width * ln(2.0) / mean_vocab) WHEN 'slices' THEN pow(0.5, width * ln(2.0) / mean_vocab)
    WHEN 'single' THEN 1 - pow(1 - 1.0 / slots::DOUBLE, mean_vocab) WHEN 'double' THEN 1 - pow(1 - 1.0 / joint::DOUBLE, mean_vocab) ELSE 0 END AS false_drop FROM d1),
d3 AS (SELECT *, false_drop * (n_units - mean_units) + mean_units AS found,
  CASE method WHEN 'rows' THEN {up('width * n_units', '(page * byte_bits)')} ELSE {up('n_units', '(page * byte_bits)')} * m END AS scanned,
  CASE method WHEN 'rows' THEN {up('width * n_units', '(page * byte_bits)')} + {up('n_units * pointer', 'page')} WHEN 'slices' THEN {up('width * n_units', '(page * byte_bits)')} + {up('n_units * pointer', 'page')}
    WHEN 'single' THEN {up('slots * pointer', 'page')} + slots * chain * posting_bucket / page
    WHEN 'double' THEN {up('slots * pointer', 'page')} + slots * inn * record_bucket / page + joint * chain * posting_bucket / page
    ELSE {up('slots * pointer', 'page')} + slots * inn * record_bucket / page + vocabulary * chain_hit * posting_bucket / page END AS space_pages FROM d2),
d4 AS (SELECT *,
  CASE method WHEN 'single' THEN 1 + chain WHEN 'double' THEN 1 + inn + chain WHEN 'exact_word' THEN 1 + inn + vocabulary / joint ELSE scanned + false_drop * n_units END AS index_miss,
  CASE method WHEN 'single' THEN 1 + chain_hit WHEN 'double' THEN 1 + (1 + inn_hit) / 2 + chain_hit WHEN 'exact_word' THEN 1 + (1 + inn_hit) / 2 + 0.5 * (vocabulary - 1) / joint + 1 + chain_hit ELSE scanned + found END AS index_hit FROM d3),
pred AS (SELECT *, 100 * space_pages * page / (n_units * mean_bytes) AS space_pct, index_hit + found * mean_bytes / page AS total_hit, index_miss + false_drop * n_units * mean_bytes / page AS total_miss,
  CASE method WHEN 'rows' THEN 1 + {up('width', '(page * byte_bits)')} WHEN 'slices' THEN 1 + width / 2 ELSE mean_vocab * (index_hit + 1) END AS insert FROM d4)"""


def designs(rows: list[dict]) -> str:
    """CTE ``dsg`` of designs given as settings."""
    from slicetext.plans.cost import DEFAULTS, LONGS

    full = [DEFAULTS | r | {"design_id": r.get("design_id", i)} for i, r in enumerate(rows)]
    values = ", ".join("(" + ", ".join([f"{r['design_id']}::INTEGER", f"'{r['method']}'", *(f"{r[c]}::BIGINT" for c in LONGS)]) + ")" for r in full)
    return f"dsg(design_id, method, {', '.join(LONGS)}) AS (VALUES {values})"


def on(values: dict) -> str:
    """CTE ``des``: the designs on a collection given by constants."""
    return f"des AS (SELECT *, {values['n_units']}::BIGINT AS n_units, {values['pairs']}::BIGINT AS pairs, {values['vocabulary']}::BIGINT AS vocabulary, {values['mean_bytes']}::DOUBLE AS mean_bytes FROM dsg)"
