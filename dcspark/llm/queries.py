"""Queries of the training-data operators, and their SQL where SQL can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table


def op1_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcspark import _tokenizer_assets

    from .secrets import scan

    return scan(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import score

    return score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .media import media_features

    return media_features(table(spark, sf_dir, "documents"), keep_media=True)


def op4_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcspark import _tokenizer_assets

    from .pieces import encode

    return encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op5_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .neardup import components_of

    return components_of(table(spark, sf_dir, "documents"))


def op6_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .urlrules import judge, seed_labels

    pages = table(spark, sf_dir, "pages")
    return judge(pages, seed_labels(pages))


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import judge

    return judge(table(spark, sf_dir, "documents"))


def op8_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .lmscore import score

    return score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels").filter(F.col("quality") == 1), leave_out=True)


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from dcspark import _tokenizer_assets

    from .tokencount import token_counts

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .mixing import plan

    return plan(table(spark, sf_dir, "documents"))


def queries() -> dict:
    return {f.__name__: f for f in (op1_secrets, op2_toxicity, op3_media, op4_pieces, op5_near_duplicates, op6_url_rules, op7_quality, op8_lm_score, op9_token_counts, op10_mixing)}


# -- the same in SQL ---------------------------------------------------------------------------------

_WORDS = r"regexp_extract_all({t}, '[^\x20\x09-\x0D]+')"
_TEXT = "coalesce(text, '')"


def _quality_sql() -> str:
    from . import quality as q

    gaps, quote = "(length(x) - length(replace(x, ' ', '')))", lambda r: "'" + r.replace("'", "''") + "'"
    symbols = f"(length(x) - length(translate(x, '{q.SYMBOLS}', '')))"
    fails = (
        f"({gaps} >= 2 AND NOT regexp_matches(x, {quote(q.SENTENCE)})) OR regexp_matches(x, {quote(q.SEPARATORS)}) OR ({symbols} > 2 AND {symbols} * 3 > {gaps} + 1) "
        f"OR (NOT regexp_matches(x, {quote(q.LOWER)}) AND regexp_matches(x, {quote(q.SHOUTED)})) OR (length(x) <= {q.BOILERPLATE_CHARS} AND regexp_matches(x, {quote(q.BOILERPLATE)}))"
    )
    return f"""
WITH d AS (SELECT doc_id, {_TEXT} AS t FROM documents),
w AS (SELECT doc_id, t, {_WORDS.format(t='t')} AS ws, [x FOR x IN string_split(t, chr(10)) IF regexp_matches(x, '[^\\x20\\x09-\\x0D]')] AS lines FROM d),
g AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, ws[i], ws[i + 1], ws[i + 2]) AS c FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w)),
r AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM g, range(0, 3) v(k) WHERE c > 1 GROUP BY doc_id),
m AS (SELECT w.doc_id, len(ws) AS n_words, length(array_to_string(ws, '')) AS word_chars, length(t) - length(translate(t, '{q.SYMBOLS}', '')) AS n_symbols,
  len(lines) - len(list_distinct(lines)) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words, length(array_to_string(lines, '')) AS line_chars,
  length(array_to_string([x FOR x IN list_distinct(lines) IF NOT ({fails})], '')) AS kept_chars FROM w LEFT JOIN r ON w.doc_id = r.doc_id),
f AS (SELECT *, n_words < {q.MIN_WORDS} OR 100 * n_repeat_words > {q.MAX_REPEAT_PERCENT} * n_words AS base_failed FROM m)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(n_dup_lines AS BIGINT) AS n_dup_lines,
  CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed, NOT base_failed AND 100 * (line_chars - kept_chars) <= {q.MAX_LOST_PERCENT} * line_chars AS kept,
  CAST(line_chars AS BIGINT) AS line_chars, CAST(kept_chars AS BIGINT) AS kept_chars FROM f"""


def _near_sql() -> str:
    from .common import A_Z, a_z
    from .neardup import PERCENT

    return f"""
WITH RECURSIVE w AS (SELECT doc_id, {_WORDS.format(t=f"translate({_TEXT}, '{A_Z}', '{a_z}')")} AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')] ELSE [array_to_string(ws[i:i + 4], ' ') FOR i IN range(1, len(ws) - 3)] END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM pairs JOIN n x ON a = x.doc_id JOIN n y ON b = y.doc_id WHERE 100 * c >= {PERCENT} * (x.n + y.n - c)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
reach(doc_id, c) AS (SELECT doc_id, doc_id FROM documents UNION SELECT e.b, reach.c FROM reach JOIN e ON e.a = reach.doc_id),
m AS (SELECT doc_id, min(c) AS component_id FROM reach GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, component_id, d.doc_id = component_id AS kept FROM documents d JOIN m ON d.doc_id = m.doc_id LEFT JOIN n ON d.doc_id = n.doc_id"""


def _mixing_sql() -> str:
    from . import mixing as m

    number = lambda text: f"CAST('0x' || substr(md5({text}), 1, 8) AS BIGINT)"
    b, times = m.BLOCK, m.MAX_EPOCHS
    return f"""
WITH d AS (SELECT doc_id, source, len({_WORDS.format(t=_TEXT)}) AS size, CASE WHEN source IS NULL THEN 'n' ELSE 's' || source END AS src FROM documents),
p AS (SELECT src, any_value(source) AS source, sum(size) AS ss, count(*) AS docs FROM d GROUP BY src),
k AS (SELECT *, row_number() OVER (ORDER BY src = 'n', src) - 1 AS i FROM p),
w AS (SELECT *, CASE i % 3 WHEN 0 THEN {m.WEIGHTS[0]} WHEN 1 THEN {m.WEIGHTS[1]} ELSE {m.WEIGHTS[2]} END AS w FROM k),
c AS (SELECT *, sum(ss) OVER () - coalesce({times} * sum(ss) OVER f, 0) AS rest, sum(w) OVER () - coalesce(sum(w) OVER f, 0) AS ww FROM w WINDOW f AS (ORDER BY ss / w, i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
o AS (SELECT *, {times} * ss * ww < rest * w AS full_ FROM c),
lev AS (SELECT max(rest / ww) FILTER (WHERE NOT full_) AS v FROM (SELECT * FROM o QUALIFY row_number() OVER (PARTITION BY full_ ORDER BY ss / w, i) = 1)),
t AS (SELECT o.*, CAST(CASE WHEN full_ THEN {times} * ss ELSE w * v END AS DOUBLE) AS target FROM o, lev),
total AS (SELECT sum(ss) // {b} + CASE WHEN sum(ss) % {b} > {b // 2} THEN 1 WHEN sum(ss) % {b} = {b // 2} THEN (sum(ss) // {b}) % 2 ELSE 0 END AS seats FROM p),
q AS (SELECT i, row_number() OVER (ORDER BY target / (2 * j + 1) DESC, i) AS place FROM (SELECT i, target, unnest(range(0, CAST({times} * ss // {b} AS BIGINT))) AS j FROM t)),
s AS (SELECT t.*, (SELECT count(*) FROM q, total WHERE q.i = t.i AND place <= seats) AS seats, (docs + {m.SHARD_DOCS - 1}) // {m.SHARD_DOCS} AS shards FROM t),
z AS (SELECT d.doc_id, d.size, d.src, ss, target, seats, {number(f"'{m.SEED}:' || d.doc_id")} AS at_ FROM d JOIN s ON d.src = s.src),
y AS (SELECT z.*, at_ % shards AS shard FROM z JOIN s ON z.src = s.src),
h AS (SELECT src, shard, sum(size) AS long_, any_value(seats) AS seats, any_value(ss) AS ss FROM y GROUP BY ALL),
h1 AS (SELECT *, {times} * long_ // {b} AS most, CASE WHEN ss > 0 THEN least({times} * long_ // {b}, floor(seats * long_ / ss + 0.5)) ELSE 0 END AS q FROM h),
h2 AS (SELECT *, seats - sum(q) OVER (PARTITION BY src) AS left_, row_number() OVER (PARTITION BY src ORDER BY CASE WHEN q < most THEN long_ / (2 * q + 1) END DESC NULLS LAST, shard) AS up,
  row_number() OVER (PARTITION BY src ORDER BY CASE WHEN q > 0 THEN long_ / (2 * q - 1) END ASC NULLS LAST, shard) AS down FROM h1),
h3 AS (SELECT src, shard, long_, CAST(q + CASE WHEN up <= left_ AND q < most THEN 1 WHEN down <= -left_ AND q > 0 THEN -1 ELSE 0 END AS BIGINT) * {b} AS words,
  {b} * ({number(f"'{m.SEED}:' || src || ':' || shard")} % greatest(1, CAST(ceil(long_ / {b}) AS BIGINT))) AS start FROM h2),
x AS (SELECT y.*, sum(size) OVER (PARTITION BY src, shard ORDER BY at_, CAST(doc_id AS VARCHAR), size ROWS UNBOUNDED PRECEDING) AS e FROM y),
l AS (SELECT x.*, e - size AS a, long_, CASE WHEN long_ > 0 THEN words // long_ ELSE 0 END AS full_, CASE WHEN long_ > 0 THEN words % long_ ELSE 0 END AS rest, start FROM x JOIN h3 ON x.src = h3.src AND x.shard = h3.shard)
SELECT doc_id, CAST(size AS BIGINT) AS size, CAST(ss AS BIGINT) AS source_size, target,
  CAST(full_ * size + greatest(0, least(e, start + rest) - greatest(a, start)) + greatest(0, least(e + long_, start + rest) - greatest(a + long_, start)) AS BIGINT) AS taken FROM l"""


def _url_sql() -> str:
    from . import urlrules as u
    from .common import A_Z, a_z

    rule = verdict = "NULL"
    for kind, text in sorted(u.RULES, key=lambda r: len(r[1])):
        name, _, start = text.partition("/")
        fits = f"(host = '{name}' OR ends_with(host, '.{name}')) AND starts_with(path, '/{start}')"
        rule, verdict = f"CASE WHEN {fits} THEN '{text}' ELSE {rule} END", f"CASE WHEN {fits} THEN '{kind}' ELSE {verdict} END"
    hosts = "[x FOR x IN string_split(host, '.') IF x <> '']"
    seeds = ", ".join(f"'{x}'" for x in u.SEEDS)
    return f"""
WITH h AS (SELECT page_id, url, translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), ''), '{A_Z}', '{a_z}') AS host, coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
t AS (SELECT row_number() OVER () AS at_, *, CASE WHEN host = '' THEN [] ELSE list_sort(list_distinct(list_concat(
  ['h' || (i - 1) || '=' || list_reverse({hosts})[i] FOR i IN range(1, len({hosts}) + 1)],
  ['w=' || y FOR y IN flatten([string_split(x, '-') FOR x IN {hosts} IF contains(x, '-')]) IF y <> ''],
  ['p=' || x FOR x IN string_split(regexp_replace(path, '[0-9]+', '#', 'g'), '/') IF x <> ''],
  ['e=' || x FOR x IN [regexp_extract(path, '\\.([A-Za-z]{{1,5}})$', 1)] IF x <> ''],
  ['q=' || string_split(x, '=')[1] FOR x IN string_split(regexp_extract(url, '(?s)^[^?#]*\\?([^#]*)', 1), '&') IF x <> '']))) END AS ts FROM h),
marks AS (SELECT page_id, max(list_has_any(regexp_split_to_array(host, '[.-]'), [{seeds}])) AS bad FROM h WHERE host <> '' GROUP BY page_id),
lb AS (SELECT at_, bad, ts FROM t JOIN marks ON t.page_id = marks.page_id WHERE len(ts) > 0),
all_ AS (SELECT count(*) AS n, count(*) FILTER (WHERE bad) AS nb FROM lb),
need AS (SELECT greatest(ceil({u.MIN_SUPPORT} * n), least({u.MIN_COUNT}, n)) AS k, greatest({u.MIN_CONFIDENCE}, 1 - {u.MAX_GOOD} * (1 - nb / n)) AS c FROM all_),
s AS (SELECT bad, [ts[i] FOR i IN range(1, len(ts) + 1) IF (m >> (i - 1)) & 1 = 1] AS ts FROM (SELECT bad, ts, unnest(range(1, 1 << len(ts))) AS m FROM lb)),
c AS (SELECT ts, count(*) AS n, count(*) FILTER (WHERE bad) AS nb FROM s GROUP BY ts HAVING count(*) FILTER (WHERE bad) > 0),
r AS (SELECT ts FROM c, need WHERE nb >= need.k AND nb >= need.c * c.n),
rr AS (SELECT ts, array_to_string(ts, ' ') AS name FROM r WHERE NOT EXISTS (SELECT 1 FROM r s WHERE len(s.ts) < len(r.ts) AND list_has_all(r.ts, s.ts))),
f AS (SELECT at_, min(name) AS mined_rule FROM t JOIN rr ON list_has_all(t.ts, rr.ts) GROUP BY at_)
SELECT t.page_id, host, path, {rule} AS rule, coalesce({verdict}, CASE WHEN mined_rule IS NOT NULL THEN 'block' ELSE 'allow' END) AS verdict, mined_rule FROM t LEFT JOIN f ON t.at_ = f.at_"""


#: Operators whose whole result SQL can say; the others are held against brute force in tests/llm.
ORACLES_BASE = {"op5_near_duplicates": _near_sql, "op6_url_rules": _url_sql, "op7_quality": _quality_sql, "op10_mixing": _mixing_sql}


def oracle_sql() -> dict[str, str]:
    return {k: f() for k, f in ORACLES_BASE.items()}
