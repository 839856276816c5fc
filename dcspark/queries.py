"""Registered queries over the given tables, and the SQL that says the same.

`queries()` maps names to callables of (spark, folder); `oracle_sql()` maps names to SQL text."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, discover as disc, evidence as ev, measures, operators as op, pli, sources, streaming, violations as vio
from .cover import EvidenceTable, find_covers, uncovered
from .encode import Encoded, assign_tid, rank_encode
from .implication import remove_implied
from .model import IMPLIES, MIRROR, NEGATE, AttrPair, Attribute, DenialConstraint, Op
from .space import PredicateSpace, build_space, same_attribute, split_by_satisfaction, value_overlap
from .storage import written

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

#: Columns and kinds of the tables as used here (l long, d double, s string, o ordered), and cross
#: pairs.  `lineitem` has the columns of few values; `whole_lineitem` has all.
TABLES = {
    "nation": ("n_nationkey l, n_name s, n_regionkey l", []),
    "supplier": ("s_suppkey l, s_name s, s_nationkey l, s_acctbal d", []),
    "customer": ("c_custkey l, c_name s, c_nationkey l, c_acctbal d, c_mktsegment s", []),
    "part": ("p_partkey l, p_name s, p_brand s, p_type s, p_size l, p_retailprice d", []),
    "documents": ("doc_id l, text s, lang s, source s, n_chars l", []),
    "labels": ("doc_id l, quality l, toxic l", [("quality", "toxic")]),
    "conversations": ("conv_id l, turn l, role s, text s", []),
    "events": ("event_id l, ts o, user_id l, event_type s, value d, props s", []),
    "orders": ("o_orderkey l, o_custkey l, o_orderstatus s, o_totalprice d, o_orderdate o, o_orderpriority s", []),
    "lineitem": ("l_linenumber l, l_discount d, l_tax d, l_returnflag s, l_linestatus s", [("l_discount", "l_tax")]),
}


def columns(name: str) -> list[tuple[str, str]]:
    return [tuple(x.split()) for x in TABLES[name][0].split(", ")]


def frame(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return sources.load(spark, folder, name, cols=[c for c, _ in columns(name)])


def frame_sql(name: str) -> str:
    return f"(SELECT {', '.join(c for c, _ in columns(name))} FROM {name})"


def static_space(name: str, cols: list[str] | None = None) -> PredicateSpace:
    """The table's space, spelled out for the SQL side; tests hold build_space against it.  Of some
    columns only, it has no cross pairs."""
    kind = {"l": "long", "d": "double", "s": "string", "o": "ordered"}
    attrs = [Attribute(c, kind[k]) for c, k in columns(name) if cols is None or c in cols]
    by = {a.name: a for a in attrs}
    groups = same_attribute(attrs)
    for a, b in TABLES[name][1] if cols is None else []:
        groups += [AttrPair(a, b, by[a].ordered), AttrPair(b, a, by[a].ordered)]
    return PredicateSpace(tuple(groups), tuple(attrs))


def register(name: str, fn: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql is not None:
        ORACLES[name] = sql


def encoded(spark: SparkSession, folder: str, name: str) -> Encoded:
    df = frame(spark, folder, name)
    return rank_encode(df, build_space(df))


# -- SQL text of evidence ------------------------------------------------------------------------


def code_sql(space: PredicateSpace) -> list[str]:
    words: list[list[str]] = [[] for _ in range(space.n_words)]
    for g, (w, at) in zip(space.groups, space.layout, strict=True):
        a, b = f'x."{g.left}"', f'y."{g.right}"'
        more = f" WHEN {a} > {b} THEN {2 << at}" if g.ordered else ""
        words[w].append(f"CASE WHEN {a} = {b} THEN {1 << at}{more} ELSE 0 END")
    return [f"CAST({' + '.join(parts)} AS BIGINT) AS w{i}" for i, parts in enumerate(words)]


def pairs_sql(name: str) -> str:
    return f"t AS (SELECT *, row_number() OVER (ORDER BY {', '.join(c for c, _ in columns(name))}) AS rid FROM {frame_sql(name)} q)"


#: Ordered pairs of two distinct tuples x and y that stand for x.w and y.w rows.
WEIGHT = "CASE WHEN x.rid = y.rid THEN x.w * (x.w - 1) ELSE x.w * y.w END"


def weighted_sql(table: str, cols: list[str]) -> str:
    """t: distinct tuples with their number of rows."""
    names = ", ".join(f'"{c}"' for c in cols)
    return f"t AS (SELECT *, row_number() OVER (ORDER BY {names}) AS rid FROM (SELECT {names}, count(*) AS w FROM {table} q GROUP BY {names}) u)"


def evidence_sql(name: str, table: str | None = None) -> str:
    s = static_space(name)
    words = ", ".join(s.words)
    return f"WITH {weighted_sql(table or name, s.columns)} SELECT {words}, CAST(sum(n) AS BIGINT) AS cnt FROM (SELECT {', '.join(code_sql(s))}, {WEIGHT} AS n FROM t x, t y) GROUP BY {words} HAVING sum(n) > 0"


def masks_cte(name: str, cols: list[str] | None = None) -> str:
    s = static_space(name, cols)
    bits = " + ".join(f"CASE WHEN {p.to_sql()} THEN {1 << i} ELSE 0 END" for i, p in enumerate(s.predicates))
    return f"{weighted_sql(name, s.columns)}, ev AS (SELECT mask, sum(n) AS cnt FROM (SELECT CAST({bits} AS BIGINT) AS mask, {WEIGHT} AS n FROM t x, t y) GROUP BY mask HAVING sum(n) > 0)"


def covers_cte(name: str, eps: str, cols: list[str] | None = None) -> str:
    """`least` (m, u): minimal covers of any length, from every choice of at most one predicate a
    group; a superset of a cover covers too, so a cover is minimal if no set of one less is one."""
    s = static_space(name, cols)
    rows = ", ".join(f"({i}, CAST({1 << i} AS BIGINT), '{p.negate()}', CAST({s.mask_of([p.negate()])} AS BIGINT))" for i, p in enumerate(s.predicates))
    choices = []
    for g in range(len(s.groups)):
        bits = [1 << i for i, h in enumerate(s.group_of) if h == g]
        choices.append(f"(VALUES (CAST(0 AS BIGINT)), {', '.join(f'({b})' for b in bits)}) g{g}(b)")
    sets = f"SELECT {' + '.join(f'g{g}.b' for g in range(len(s.groups)))} AS m FROM {', '.join(choices)}"
    allowed = f"floor(CAST({eps} AS DECIMAL(18, 9)) * n)"
    return (
        f"{masks_cte(name, cols)}, p(i, bit, txt, neg) AS (VALUES {rows}), total AS (SELECT coalesce(sum(cnt), 0) AS n FROM ev), "
        f"scored AS (SELECT m, coalesce(sum(cnt) FILTER (WHERE mask & m = 0), 0) AS u FROM ({sets}) z LEFT JOIN ev ON true GROUP BY m), "
        f"ok AS (SELECT m, u FROM scored, total WHERE u <= {allowed}), "
        "least AS (SELECT m, u FROM ok WHERE m <> 0 AND NOT EXISTS (SELECT 1 FROM ok o JOIN p ON ok.m & p.bit <> 0 AND o.m = ok.m - p.bit))"
    )


def covers_sql(name: str, eps: str, max_len: int | None = None) -> str:
    """Minimal covers as constraints, of any length or of up to so many predicates."""
    short = f" AND bit_count(m) <= {max_len}" if max_len else ""
    return (
        f"WITH {covers_cte(name, eps)} "
        f"SELECT 'not(' || string_agg(txt, ' and ' ORDER BY txt) || ')' AS dc, CAST(any_value(u) AS BIGINT) AS violations FROM least, p WHERE m & bit <> 0{short} GROUP BY m"
    )


def measured_sql(name: str, eps: str) -> str:
    """Minimal constraints with all their measures."""
    s = static_space(name)
    attr = ", ".join(f"({i}, '{p.left}', '{p.right}', '{p.negate().op.value}')" for i, p in enumerate(s.predicates))
    return (
        f"WITH {covers_cte(name, eps)}, a(i, l, r, o) AS (VALUES {attr}), "
        "named AS (SELECT m, any_value(u) AS u, 'not(' || string_agg(txt, ' and ' ORDER BY txt) || ')' AS dc, sum(neg) AS d, count(*) AS k FROM least, p WHERE m & bit <> 0 GROUP BY m), "
        "sym AS (SELECT m, count(DISTINCT z) AS c FROM (SELECT m, unnest([l, r, '#' || o]) AS z FROM least, a JOIN p ON a.i = p.i WHERE m & bit <> 0) GROUP BY m), "
        "cov AS (SELECT m, sum(CASE WHEN h < k THEN (h + 1) / k * cnt END) / sum(CASE WHEN h < k THEN cnt END) AS c FROM (SELECT m, k, cnt, bit_count(mask & CAST(d AS BIGINT)) AS h FROM named, ev) GROUP BY m) "
        "SELECT dc, CAST(u AS BIGINT) AS violations, round(u / n, 12) AS g1, CAST(sym.c AS INTEGER) AS symbols, round(2 / sym.c, 9) AS succinctness, round(cov.c, 9) AS coverage FROM named JOIN sym ON named.m = sym.m JOIN cov ON named.m = cov.m, total"
    )


def dc_rows(spark: SparkSession, space: PredicateSpace, covers) -> DataFrame:
    return spark.createDataFrame([(str(space.dc(c.mask)), c.uncovered) for c in covers], "dc string, violations long")


# -- predicate space -----------------------------------------------------------------------------


def _space_sql(name: str) -> str:
    s = static_space(name)
    return "SELECT * FROM (VALUES " + ", ".join(f"({i}, '{p.left}', '{p.op.value}', '{p.right}', {g})" for i, (p, g) in enumerate(zip(s.predicates, s.group_of, strict=True))) + ") v(position, \"left\", op, \"right\", pair)"


for _t in ("customer", "part", "documents", "labels", "lineitem", "nation", "conversations"):
    register(f"predicate_space_{_t}", lambda spark, d, t=_t: build_space(frame(spark, d, t)).as_dataframe(spark), _space_sql(_t))


def _overlap_sql(table: str, pairs: list[tuple[str, str]]) -> str:
    one = (
        "SELECT '{a}' AS a, '{b}' AS b, (SELECT count(*) FROM (SELECT DISTINCT {a} FROM {t} INTERSECT SELECT DISTINCT {b} FROM {t})) AS common, (SELECT count(DISTINCT {a}) FROM {t}) AS distinct_a, (SELECT count(DISTINCT {b}) FROM {t}) AS distinct_b"
    )
    body = " UNION ALL ".join(one.format(a=a, b=b, t=table) for a, b in pairs)
    return f"SELECT a, b, CAST(common AS BIGINT) AS common, CAST(distinct_a AS BIGINT) AS distinct_a, CAST(distinct_b AS BIGINT) AS distinct_b, round(common / (distinct_a + distinct_b - common), 9) AS share FROM ({body})"


for _t, _pairs in {"orders": [("o_orderkey", "o_custkey")], "lineitem": [("l_discount", "l_tax"), ("l_orderkey", "l_partkey"), ("l_partkey", "l_suppkey")], "labels": [("quality", "toxic"), ("doc_id", "quality")]}.items():
    register(
        f"value_overlap_{_t}",
        lambda spark, d, t=_t, p=_pairs: value_overlap(sources.load(spark, d, t), p).withColumn("share", F.round("share", 9)),
        _overlap_sql(_t, _pairs),
    )

_OPS = [(o.value, "".join(x.value + " " for x in Op if x in IMPLIES[o]).strip(), NEGATE[o].value, MIRROR[o].value) for o in Op]
register(
    "operator_tables",
    lambda spark, d: spark.createDataFrame(_OPS, "op string, implied string, negation string, mirror string"),
    "SELECT * FROM (VALUES ('=', '= <= >=', '!=', '='), ('!=', '!=', '=', '!='), ('<', '!= < <=', '>=', '>'), ('<=', '<=', '>', '>='), ('>', '!= > >=', '<=', '<'), ('>=', '>=', '<', '<=')) v(op, implied, negation, mirror)",
)

# -- tuple ids, indexes, closed forms --------------------------------------------------------------

register(
    "tid_orders",
    lambda spark, d: assign_tid(frame(spark, d, "orders")).select("tid", "o_orderkey"),
    f"SELECT CAST(row_number() OVER (ORDER BY o_orderkey, o_custkey, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority) - 1 AS BIGINT) AS tid, o_orderkey FROM {frame_sql('orders')}",
)


def _employee_ids(spark: SparkSession, d: str) -> DataFrame:
    """Pair ids of Position = and of Hired > in the running example, numbered as the example does."""
    rows = [(*r, i) for i, r in enumerate(sources.EMPLOYEES)]
    df = spark.createDataFrame(rows, "Name string, Phone string, Position string, Salary long, Hired long, tid long")
    enc = Encoded(df.selectExpr("tid", "dense_rank() over (order by Position) as r0", "dense_rank() over (order by Hired) as r1"), 6, PredicateSpace(()), {"Position": "r0", "Hired": "r1"})
    eq = pli.pair_ids(pli.cluster_pairs(*[pli.build_pli(enc, "Position").filter("rank = 1")] * 2, Op.EQ), 6).select(F.lit("DBA =").alias("what"), "pair_id")
    gt = pli.pair_ids(pli.cluster_pairs(*[pli.build_pli(enc, "Hired")] * 2, Op.GT), 6).select(F.lit("Hired >").alias("what"), "pair_id")
    return eq.unionAll(gt)


register("pair_ids_employees", _employee_ids, "SELECT * FROM (VALUES ('DBA =', CAST(22 AS BIGINT)), ('DBA =', 27), ('Hired >', 1), ('Hired >', 2), ('Hired >', 3), ('Hired >', 4), ('Hired >', 31), ('Hired >', 32), ('Hired >', 33), ('Hired >', 34)) v(what, pair_id)")


def _pli_text(p: DataFrame) -> DataFrame:
    return p.select(F.col("size").cast("long").alias("size"), F.array_join(F.col("tids").cast("array<string>"), ",").alias("tids"))


def _pli_sql(name: str, keys: list[str], having: str = "") -> str:
    return f"WITH {pairs_sql(name)} SELECT CAST(count(*) AS BIGINT) AS size, string_agg(CAST(rid - 1 AS VARCHAR), ',' ORDER BY rid) AS tids FROM t GROUP BY {', '.join(keys)}{having}"


for _n, _a in {"nation": "n_regionkey", "customer": "c_mktsegment", "events": "user_id", "part": "p_size"}.items():
    register(f"pli_{_n}_{_a}", lambda spark, d, n=_n, a=_a: _pli_text(pli.build_pli(encoded(spark, d, n), a, order="desc")), _pli_sql(_n, [_a]))
register("pli_stripped_documents_text", lambda spark, d: _pli_text(pli.build_pli(encoded(spark, d, "documents"), "text", stripped=True)), _pli_sql("documents", ["text"], " HAVING count(*) > 1"))
register("pli_intersection_customer", lambda spark, d: _pli_text(pli.intersect_pli(encoded(spark, d, "customer"), ["c_nationkey", "c_mktsegment"])), _pli_sql("customer", ["c_nationkey", "c_mktsegment"]))


def _cluster_ids(spark: SparkSession, d: str, a: str, b: str, o: Op) -> DataFrame:
    enc = rank_encode(frame(spark, d, "nation"), PredicateSpace((AttrPair("n_nationkey", "n_nationkey", True), AttrPair("n_name", "n_name", False), AttrPair("n_regionkey", "n_regionkey", True), AttrPair("n_nationkey", "n_regionkey", True)), tuple(static_space("nation").attrs)))
    return pli.pair_ids(pli.cluster_pairs(pli.build_pli(enc, a), pli.build_pli(enc, b), o), enc.n)


for _q, _a, _b, _o in (("eq", "n_regionkey", "n_regionkey", Op.EQ), ("cross_eq", "n_nationkey", "n_regionkey", Op.EQ), ("gt", "n_regionkey", "n_regionkey", Op.GT), ("cross_gt", "n_nationkey", "n_regionkey", Op.GT)):
    register(
        f"cluster_pairs_{_q}_nation", partial(_cluster_ids, a=_a, b=_b, o=_o),
        f"WITH {pairs_sql('nation')} SELECT CAST((x.rid - 1) * 25 + y.rid - 1 AS BIGINT) AS pair_id FROM t x, t y WHERE x.rid <> y.rid AND x.{_a} {_o.value} y.{_b}",
    )
register(
    "clip_lists_nation",
    lambda spark, d: pli.pair_ids(pli.clip_lists(pli.cluster_pairs(*[pli.build_pli(encoded(spark, d, "nation"), "n_regionkey")] * 2, Op.EQ), 110, 263, 25), 25),
    f"WITH {pairs_sql('nation')} SELECT id AS pair_id FROM (SELECT CAST((x.rid - 1) * 25 + y.rid - 1 AS BIGINT) AS id FROM t x, t y WHERE x.rid <> y.rid AND x.n_regionkey = y.n_regionkey) WHERE id >= 110 AND id < 263",
)
register("probe_next_part_size", lambda spark, d: pli.probe_next(pli.build_pli(encoded(spark, d, "part"), "p_size"), 20).select(F.col("next_rank").cast("long").alias("next_rank")), "SELECT CAST(min(r) AS BIGINT) AS next_rank FROM (SELECT dense_rank() OVER (ORDER BY p_size) AS r FROM part) WHERE r > 20")


def _satisfied_sql(name: str) -> str:
    s = static_space(name)
    one = " UNION ALL ".join(f"SELECT '{p}' AS predicate, coalesce(sum(cnt) FILTER (WHERE mask & {1 << i} <> 0), 0) AS satisfied, sum(cnt) AS n FROM ev" for i, p in enumerate(s.predicates))
    return f"WITH {masks_cte(name)} SELECT predicate, CAST(satisfied AS BIGINT) AS satisfied, round(satisfied / n, 9) AS rate FROM ({one})"


for _t in ("customer", "part", "documents", "nation", "labels"):
    register(f"satisfied_pairs_{_t}", lambda spark, d, t=_t: pli.satisfied_pairs(encoded(spark, d, t)).withColumn("rate", F.round("rate", 9)), _satisfied_sql(_t))


def _fixes_sql(name: str) -> str:
    s = static_space(name)
    states = []
    for g in s.groups:
        a, b = f'x."{g.left}"', f'y."{g.right}"'
        states.append((f"sum(CASE WHEN {a} = {b} THEN 1 ELSE 0 END)", f"sum(CASE WHEN {a} > {b} THEN 1 ELSE 0 END)" if g.ordered else None))
    sums = ", ".join(f"{e} AS e{i}, {g or '0'} AS g{i}" for i, (e, g) in enumerate(states))
    o = [g.ordered for g in s.groups]
    total = {
        "ne_lt": [f"e{i} + g{i}" for i in range(len(o))],
        "ne_gt": [f"n - g{i}" if o[i] else f"e{i}" for i in range(len(o))],
        "ne_only": ["n" if o[i] else f"e{i}" for i in range(len(o))],
        "none": ["n" for _ in o],
        "both": ["n" if o[i] else f"e{i}" for i in range(len(o))],
        "measured": [f"n - greatest(e{i}, g{i}, n - e{i} - g{i})" if o[i] else f"n - greatest(e{i}, n - e{i})" for i in range(len(o))],
    }
    body = " UNION ALL ".join(f"SELECT '{k}' AS policy, {' + '.join(v)} AS fixes, n FROM s" for k, v in total.items())
    return f"WITH {pairs_sql(name)}, s AS (SELECT count(*) AS n, {sums} FROM t x, t y WHERE x.rid <> y.rid) SELECT policy, CAST(fixes AS BIGINT) AS fixes, round(fixes / n, 9) AS per_pair FROM ({body})"


for _t in ("customer", "part", "labels", "documents"):
    register(f"fix_counts_{_t}", lambda spark, d, t=_t: ev.all_fixes(encoded(spark, d, t)).withColumn("per_pair", F.round("per_pair", 9)), _fixes_sql(_t))

_N = static_space("nation")
_STATE = code_sql(_N)
register(
    "corrections_nation",
    lambda spark, d: ev.state_corrections(encoded(spark, d, "nation")),
    f"WITH {pairs_sql('nation')}, pr AS (SELECT CAST((x.rid - 1) * 25 + y.rid - 1 AS BIGINT) AS pair_id, x.n_nationkey a, y.n_nationkey b, x.n_name c, y.n_name e, x.n_regionkey f, y.n_regionkey g FROM t x, t y WHERE x.rid <> y.rid) "
    "SELECT pair_id, CAST(1 AS BIGINT) AS w0 FROM pr WHERE a = b UNION ALL SELECT pair_id, 2 FROM pr WHERE a > b UNION ALL SELECT pair_id, 4 FROM pr WHERE c = e UNION ALL SELECT pair_id, 8 FROM pr WHERE f = g UNION ALL SELECT pair_id, 16 FROM pr WHERE f > g",
)
register(
    "reconstruct_nation",
    lambda spark, d: ev.reconstruct(ev.state_corrections(encoded(spark, d, "nation")), encoded(spark, d, "nation").space),
    f"WITH {pairs_sql('nation')} SELECT * FROM (SELECT CAST((x.rid - 1) * 25 + y.rid - 1 AS BIGINT) AS pair_id, {_STATE[0]} FROM t x, t y WHERE x.rid <> y.rid) WHERE w0 <> 0",
)
for _p in ("ne_lt", "ne_gt", "ne_only", "none", "both"):
    register(
        f"mask_evidence_{_p}_nation", lambda spark, d, p=_p: ev.mask_evidence(encoded(spark, d, "nation"), p).select("mask", F.col("cnt").cast("long").alias("cnt")), f"WITH {masks_cte('nation')} SELECT mask, CAST(cnt AS BIGINT) AS cnt FROM ev",
    )

# -- evidence plans ------------------------------------------------------------------------------

ENGINES = {
    "ahead": (lambda e: ev.ahead(e), list(TABLES)),
    "dense": (lambda e: ev.dense(e), [t for t in TABLES if t != "lineitem"]),
    "collapsed": (lambda e: ev.collapsed(e), ["labels", "customer", "lineitem", "conversations", "orders"]),
    "sparse": (lambda e: ev.sparse(e), ["nation", "supplier", "labels"]),
    "tiled": (lambda e: ev.tiled(e), ["customer", "part", "labels"]),
    "all_predicate_index": (lambda e: baselines.all_predicate_index(e), ["nation", "labels", "supplier"]),
}
for _e, (_f, _tables) in ENGINES.items():
    for _t in _tables:
        register(f"evidence_{_e}_{_t}", lambda spark, d, f=_f, t=_t: f(encoded(spark, d, t)), evidence_sql(_t))
for _t in ("nation", "labels", "customer"):
    register(f"evidence_naive_{_t}", lambda spark, d, t=_t: ev.naive(frame(spark, d, t), build_space(frame(spark, d, t))), evidence_sql(_t))
for _t in ("customer", "documents"):
    register(f"evidence_pairwise_scan_{_t}", lambda spark, d, t=_t: baselines.pairwise_scan(frame(spark, d, t), build_space(frame(spark, d, t))), evidence_sql(_t))


def _whole(spark: SparkSession, d: str, t: str) -> DataFrame:
    df = sources.load(spark, d, t)
    return ev.evidence_profile(ev.ahead(rank_encode(df, build_space(df))))


# All columns and rows; too many pairs for SQL, and held against the other plans in tests.
register("evidence_ahead_profile_whole_lineitem", partial(_whole, t="lineitem"))


def _wide(spark: SparkSession, d: str, view: str, n: int) -> DataFrame:
    df = sources.prefix(getattr(sources, view)(spark, d), n)
    enc = rank_encode(df, build_space(df, cross=False))
    out = ev.ahead(enc)
    seen = ev.naive(df, enc.space)
    return out.exceptAll(seen).withColumn("side", F.lit("ahead")).unionAll(seen.exceptAll(out).withColumn("side", F.lit("naive"))).agg(F.count("*").alias("differences"))


for _v, _n in (("sales_wide", 200), ("trade_pairs", 300)):  # prefixes, since every pair is evaluated on raw values too
    register(f"evidence_ahead_equals_naive_prefix{_n}_{_v}", partial(_wide, view=_v, n=_n), "SELECT CAST(0 AS BIGINT) AS differences")


def _append(spark: SparkSession, d: str) -> DataFrame:
    """The last quarter of the tuples joins the evidence of the others."""
    enc = encoded(spark, d, "events")
    first = enc.n - enc.n // 4
    old = Encoded(enc.df.filter(F.col("tid") < first), first, enc.space, enc.column)
    return ev.append(ev.dense(old), enc, first)


register("evidence_append_events", _append, evidence_sql("events"))
for _t in ("customer", "part", "documents", "lineitem"):
    register(
        f"evidence_ratio_{_t}", lambda spark, d, t=_t: ev.evidence_ratio(ev.collapsed(encoded(spark, d, t))).withColumn("ratio", F.round("ratio", 9)),
        f"WITH e AS ({evidence_sql(_t)}) SELECT CAST(count(*) AS BIGINT) AS distinct_evidence, CAST(sum(cnt) AS BIGINT) AS pairs, round(count(*) / sum(cnt), 9) AS ratio FROM e",
    )
register("evidence_multiplicity_part", lambda spark, d: ev.multiplicity(ev.dense(encoded(spark, d, "part"))).select(F.col("pairs").cast("long").alias("pairs")), "SELECT CAST(count(*) * (count(*) - 1) AS BIGINT) AS pairs FROM part")
register("evidence_profile_part", lambda spark, d: ev.evidence_profile(ev.dense(encoded(spark, d, "part"))).select(F.col("distinct_evidence").cast("long").alias("distinct_evidence"), "largest", F.col("singletons").cast("long").alias("singletons")), f"WITH e AS ({evidence_sql('part')}) SELECT CAST(count(*) AS BIGINT) AS distinct_evidence, max(cnt) AS largest, CAST(count(*) FILTER (WHERE cnt = 1) AS BIGINT) AS singletons FROM e")


def _expand_sql(name: str) -> str:
    s = static_space(name)
    texts = " || ".join(f"CASE WHEN mask & {1 << i} <> 0 THEN '{p};' ELSE '' END" for i, p in enumerate(s.predicates))
    return f"WITH {masks_cte(name)} SELECT {texts} AS predicates, CAST(cnt AS BIGINT) AS cnt FROM ev"


register("evidence_expand_nation", lambda spark, d: ev.expand(ev.dense(e := encoded(spark, d, "nation")), e.space).select(F.concat(F.array_join("predicates", ";"), F.lit(";")).alias("predicates"), "cnt"), _expand_sql("nation"))
register("evidence_sampled_customer", lambda spark, d: ev.sampled(frame(spark, d, "customer"), static_space("customer"), 500)[0])
register(
    "tiles_nation", lambda spark, d: ev.tiles(spark, 25, 100),
    "SELECT CAST(i AS BIGINT) AS chunk, CAST(i * 100 AS BIGINT) AS low, CAST(least(625, (i + 1) * 100) AS BIGINT) AS high FROM range(0, 7) r(i)",
)
register(
    "plan_choice_tables",
    lambda spark, d: spark.createDataFrame([(t, disc.choose(encoded(spark, d, t)).plan) for t in ("nation", "customer", "labels", "part")], "table_name string, plan string"),
)

# -- covers and constraints --------------------------------------------------------------------------


def _covers(spark: SparkSession, d: str, t: str, eps: str, backend: str = "driver", **how) -> DataFrame:
    enc = encoded(spark, d, t)
    return dc_rows(spark, enc.space, find_covers(ev.collapsed(enc).persist() if backend != "driver" else ev.collapsed(enc), enc.space, eps, backend=backend, **how))


for _t in ("nation", "customer", "part", "documents", "supplier", "conversations"):
    for _tag, _eps in (("0", "0"), ("001", "0.01"), ("005", "0.05")):
        register(f"covers_len3_eps{_tag}_{_t}", partial(_covers, t=_t, eps=_eps, max_len=3), covers_sql(_t, _eps, 3))
        register(f"covers_eps{_tag}_{_t}", partial(_covers, t=_t, eps=_eps), covers_sql(_t, _eps))
for _b in ("branches", "frontier"):
    register(f"covers_{_b}_documents", partial(_covers, t="documents", eps="0.01", backend=_b), covers_sql("documents", "0.01"))
for _o in ("static", "schema"):
    register(f"covers_order_{_o}_part", partial(_covers, t="part", eps="0.01", order=_o), covers_sql("part", "0.01"))
register("covers_siblings_all_documents", partial(_covers, t="documents", eps="0.01", siblings="all"), covers_sql("documents", "0.01"))


def _inverted(spark: SparkSession, d: str) -> DataFrame:
    enc = encoded(spark, d, "documents")
    table = EvidenceTable.load(ev.collapsed(enc), enc.space)
    return spark.createDataFrame([(str(enc.space.dc(m)), 0) for m in baselines.invert(table.masks, enc.space)], "dc string, violations long")


register("covers_inversion_documents", _inverted, covers_sql("documents", "0"))


def _enumerated(spark: SparkSession, d: str) -> DataFrame:
    enc = encoded(spark, d, "documents")
    return dc_rows(spark, enc.space, baselines.enumerate_covers(EvidenceTable.load(ev.collapsed(enc), enc.space), enc.space, "0.01", len(enc.space.groups)))


register("covers_enumeration_documents", _enumerated, covers_sql("documents", "0.01"))
for _t, _grid in (("documents", None), ("customer", (2, 2))):
    register(
        f"dcs_sample_refine{'_parallel' if _grid else ''}_{_t}",
        lambda spark, d, t=_t, g=_grid: spark.createDataFrame([(str(e.space.dc(m)), 0) for e in [encoded(spark, d, t)] for m in baselines.sample_and_refine(e, parallel_grid=g).covers], "dc string, violations long"),
        covers_sql(_t, "0"),
    )
for _t in ("nation", "customer", "documents", "part"):
    register(f"dcs_exact_{_t}", lambda spark, d, t=_t: disc.discover(frame(spark, d, t), "0", remove_implied=False).select("dc", "violations"), covers_sql(_t, "0"))
    register(f"dcs_approx_{_t}", lambda spark, d, t=_t: disc.discover(frame(spark, d, t), "0.01", remove_implied=False).select("dc", "violations"), covers_sql(_t, "0.01"))
    register(
        f"dcs_measured_{_t}",
        lambda spark, d, t=_t: disc.discover(frame(spark, d, t), "0.01", remove_implied=False).select("dc", "violations", F.round("g1", 12).alias("g1"), "symbols", F.round("succinctness", 9).alias("succinctness"), F.round("coverage", 9).alias("coverage")),
        measured_sql(_t, "0.01"),
    )
    register(f"dcs_irreducible_{_t}", lambda spark, d, t=_t: disc.discover(frame(spark, d, t), "0"))
register("discover_employees", lambda spark, d: disc.discover(sources.employees(spark)).select("dc", "violations", "symbols"),
    "SELECT dc, CAST(0 AS BIGINT) AS violations, CAST(s AS INTEGER) AS symbols FROM (VALUES ('not(x.Salary = y.Salary)', 2), ('not(x.Hired > y.Hired and x.Salary >= y.Salary)', 4), ('not(x.Hired > y.Hired and x.Name = y.Name and x.Position = y.Position)', 5), "
    "('not(x.Hired = y.Hired and x.Name = y.Name and x.Position != y.Position)', 5), ('not(x.Name = y.Name and x.Phone != y.Phone and x.Position = y.Position)', 5), ('not(x.Hired > y.Hired and x.Phone = y.Phone and x.Position != y.Position)', 6), "
    "('not(x.Hired = y.Hired and x.Name != y.Name and x.Phone = y.Phone and x.Position = y.Position)', 6)) v(dc, s)")  # fmt: skip
for _s in range(2, 7):
    register(
        f"covers_symbols{_s}_documents",
        lambda spark, d, s=_s: disc.discover(frame(spark, d, "documents"), "0.01", max_symbols=s, remove_implied=False).select("dc", "violations", "symbols"),
        f"WITH c AS ({covers_sql('documents', '0.01')}), s AS (SELECT *, CAST((SELECT count(DISTINCT z) FROM (SELECT unnest(regexp_extract_all(dc, '[xy]\\.[a-z_]+')) AS q) v, LATERAL (SELECT substr(q, 3) AS z) w) + "
        f"(SELECT count(DISTINCT q) FROM (SELECT unnest(regexp_extract_all(dc, '[!<>=]+')) AS q) v) AS INTEGER) AS symbols FROM c) SELECT dc, violations, symbols FROM s WHERE symbols <= {_s}",
    )

# -- measures ------------------------------------------------------------------------------------

RULES = {
    "documents": ["not(x.text = y.text and x.lang != y.lang)", "not(x.text = y.text and x.source != y.source)", "not(x.n_chars = y.n_chars and x.text != y.text)", "not(x.text = y.text)"],
    "customer": ["not(x.c_nationkey = y.c_nationkey and x.c_mktsegment = y.c_mktsegment)", "not(x.c_acctbal = y.c_acctbal)", "not(x.c_custkey < y.c_custkey and x.c_acctbal > y.c_acctbal)"],
}


def _histogram_cte(name: str) -> str:
    s = static_space(name)
    parts = []
    for text in RULES[name]:
        dc = DenialConstraint.parse(text)
        parts.append(f"SELECT '{dc}' AS dc, {len(dc)} AS m, bit_count(mask & {s.mask_of(dc.predicates)}) AS k, cnt FROM ev")
    return f"{masks_cte(name)}, h AS ({' UNION ALL '.join(parts)})"


def _coverage_sql(name: str) -> str:
    return f"WITH {_histogram_cte(name)} SELECT dc, round(sum(CASE WHEN k < m THEN (k + 1.0) / m * cnt END) / sum(CASE WHEN k < m THEN cnt END), 6) AS coverage FROM h GROUP BY dc"


for _t in RULES:
    for _strategy in ("broadcast", "prefix_tree"):
        register(
            f"coverage_{_strategy}_{_t}",
            lambda spark, d, t=_t, s=_strategy: measures.coverage(ev.collapsed(e := encoded(spark, d, t)), e.space, [DenialConstraint.parse(x) for x in RULES[t]], strategy=s).select("dc", F.round("coverage", 6).alias("coverage")),
            _coverage_sql(_t),
        )

    register(
        f"coverage_histogram_{_t}",
        lambda spark, d, t=_t: measures.histogram_maps(ev.collapsed(e := encoded(spark, d, t)), e.space, [DenialConstraint.parse(x) for x in RULES[t]]).select("dc", "pairs", F.explode("shares").alias("k", "share")).select("dc", "k", F.col("pairs")[F.col("k")].alias("pairs"), F.round("share", 9).alias("share")),
        f"WITH {_histogram_cte(_t)}, c AS (SELECT dc, CAST(k AS INTEGER) AS k, CAST(sum(cnt) AS BIGINT) AS pairs FROM h WHERE k < m GROUP BY dc, k) SELECT dc, k, pairs, round(pairs / sum(pairs) OVER (PARTITION BY dc), 9) AS share FROM c",
    )

    def _g1(spark: SparkSession, d: str, t: str) -> DataFrame:
        enc, out = encoded(spark, d, t), []
        e = ev.collapsed(enc)
        for text in RULES[t]:
            dc = DenialConstraint.parse(text)
            out.append(uncovered(e, enc.space, [p.negate() for p in dc.predicates]).select(F.lit(str(dc)).alias("dc"), F.col("uncovered").cast("long").alias("violations"), F.round(F.col("uncovered") / enc.pairs, 12).alias("g1")))
        return op.union_all(out)

    register(
        f"g1_{_t}", partial(_g1, t=_t),
        f"WITH {pairs_sql(_t)}, n AS (SELECT count(*) * (count(*) - 1) AS n FROM t) SELECT dc, CAST(v AS BIGINT) AS violations, round(v / n, 12) AS g1 FROM n, ("
        + " UNION ALL ".join(f"SELECT '{DenialConstraint.parse(x)}' AS dc, (SELECT count(*) FROM t x, t y WHERE x.rid <> y.rid AND {DenialConstraint.parse(x).to_sql()}) AS v" for x in RULES[_t]) + ")",
    )
register("succinctness_documents", lambda spark, d: spark.createDataFrame([(str(x), x.symbols, round(measures.succinctness(x), 6)) for x in map(DenialConstraint.parse, RULES["documents"])], "dc string, symbols int, succinctness double"),
    "SELECT dc, CAST(s AS INTEGER) AS symbols, round(2.0 / s, 6) AS succinctness FROM (VALUES ('not(x.lang != y.lang and x.text = y.text)', 4), ('not(x.source != y.source and x.text = y.text)', 4), ('not(x.n_chars = y.n_chars and x.text != y.text)', 4), ('not(x.text = y.text)', 2)) v(dc, s)")
for _by in ("coverage", "succinctness", "g1"):
    register(f"top10_by_{_by}_documents", lambda spark, d, by=_by: disc.discover(frame(spark, d, "documents"), "0.01", rank_by=by, top_k=10))
register("rank_weighted_documents", lambda spark, d: measures.rank(disc.discover(frame(spark, d, "documents"), "0.01"), {"coverage": 0.5, "succinctness": 0.5}, 10))
register("prune_documents", lambda spark, d: measures.prune(disc.discover(frame(spark, d, "documents"), "0.01"), min_coverage=0.5, max_symbols=6, max_g1=0.005))
register("dc_views_documents", lambda spark, d: _views(spark, disc.discover(frame(spark, d, "documents"), "0")))


def _views(spark: SparkSession, dcs: DataFrame) -> DataFrame:
    """Constraints that are keys, functional or order dependencies."""
    from .implication import as_fd, as_key, as_order

    rows = []
    for r in dcs.select("dc").collect():  # one row per constraint
        dc = DenialConstraint.parse(r.dc)
        if (k := as_key(dc)) is not None:
            rows.append((r.dc, "key", ", ".join(sorted(k))))
        elif (f := as_fd(dc)) is not None:
            rows.append((r.dc, "fd", f"{', '.join(sorted(f.determinant))} -> {f.dependent}"))
        elif as_order(dc) is not None:
            rows.append((r.dc, "order", str(dc)))
    return spark.createDataFrame(rows, "dc string, kind string, rule string")


# -- given constraints ---------------------------------------------------------------------------

CHECKS = {
    "documents_text_lang": ("documents", "not(x.text = y.text and x.lang != y.lang)"),
    "documents_text": ("documents", "not(x.text = y.text)"),
    "documents_text_source": ("documents", "not(x.text = y.text and x.source != y.source)"),
    "documents_chars_text": ("documents", "not(x.n_chars = y.n_chars and x.text != y.text)"),
    "events_order": ("events", "not(x.event_id < y.event_id and x.ts >= y.ts)"),
    "events_key": ("events", "not(x.user_id = y.user_id and x.event_type = y.event_type and x.props = y.props)"),
    "part_price_ge": ("part", "not(x.p_partkey < y.p_partkey and x.p_retailprice >= y.p_retailprice)"),
    "part_price_gt": ("part", "not(x.p_partkey < y.p_partkey and x.p_retailprice > y.p_retailprice)"),
    "part_price_eq": ("part", "not(x.p_retailprice = y.p_retailprice)"),
    "part_key": ("part", "not(x.p_name = y.p_name and x.p_brand = y.p_brand and x.p_type = y.p_type and x.p_size = y.p_size)"),
    "customer_acctbal": ("customer", "not(x.c_acctbal = y.c_acctbal)"),
    "customer_nation_segment": ("customer", "not(x.c_nationkey = y.c_nationkey and x.c_mktsegment = y.c_mktsegment)"),
    "customer_name_order": ("customer", "not(x.c_custkey < y.c_custkey and x.c_name >= y.c_name)"),
    "supplier_nation": ("supplier", "not(x.s_nationkey = y.s_nationkey)"),
    "conversations_key": ("conversations", "not(x.conv_id = y.conv_id and x.turn = y.turn)"),
    "conversations_turn_role": ("conversations", "not(x.turn = y.turn and x.role != y.role)"),
    "nation_order": ("nation", "not(x.n_nationkey < y.n_nationkey and x.n_regionkey > y.n_regionkey)"),
    "nation_cross": ("nation", "not(x.n_nationkey = y.n_regionkey)"),
    "orders_key": ("orders", "not(x.o_custkey = y.o_custkey and x.o_orderdate = y.o_orderdate)"),
    "orders_status_order": ("orders", "not(x.o_orderstatus = y.o_orderstatus and x.o_totalprice < y.o_totalprice)"),
    "orders_date_price": ("orders", "not(x.o_orderdate < y.o_orderdate and x.o_totalprice > y.o_totalprice)"),
    "orders_status_date_price": ("orders", "not(x.o_orderstatus = y.o_orderstatus and x.o_orderdate <= y.o_orderdate and x.o_totalprice >= y.o_totalprice)"),
    "labels_quality_toxic": ("labels", "not(x.quality = y.quality and x.toxic != y.toxic)"),
    "labels_toxic_quality": ("labels", "not(x.quality != y.quality and x.toxic = y.toxic)"),
    "labels_cross_le": ("labels", "not(x.quality <= y.toxic)"),
    "conversations_two_differ": ("conversations", "not(x.turn = y.turn and x.role != y.role and x.conv_id != y.conv_id)"),
}


def check_sql(table: str, text: str) -> str:
    dc = DenialConstraint.parse(text)
    return (
        f"WITH {weighted_sql(table, sorted(dc.attributes))}, n AS (SELECT sum(w) * (sum(w) - 1) AS n FROM t) "
        f"SELECT CAST(v AS BIGINT) AS violations, CAST(n AS BIGINT) AS pairs, round(v / n, 12) AS g1 FROM n, (SELECT coalesce(sum({WEIGHT}), 0) AS v FROM t x, t y WHERE {dc.to_sql()})"
    )


def _check(spark: SparkSession, d: str, t: str, dc: str, strategy: str = "auto") -> DataFrame:
    return vio.check(sources.load(spark, d, t), dc, strategy).withColumn("g1", F.round("g1", 12))


for _q, (_t, _dc) in CHECKS.items():
    register(f"check_{_q}", partial(_check, t=_t, dc=_dc), check_sql(_t, _dc))
register("check_self_join_part_price", partial(_check, t="part", dc=CHECKS["part_price_ge"][1], strategy="self_join"), check_sql(*CHECKS["part_price_ge"]))
_TAX = "not(x.l_returnflag = y.l_returnflag and x.l_discount < y.l_tax and x.l_tax > y.l_discount)"
register("check_lineitem_tax_shape", lambda spark, d: vio.check(frame(spark, d, "lineitem"), _TAX).withColumn("g1", F.round("g1", 12)), check_sql("lineitem", _TAX))
register(
    "violating_pairs_documents_text",
    lambda spark, d: vio.violating_pairs(frame(spark, d, "documents"), "not(x.text = y.text)").select("x_tid", "y_tid"),
    f"WITH {pairs_sql('documents')} SELECT CAST(x.rid - 1 AS BIGINT) AS x_tid, CAST(y.rid - 1 AS BIGINT) AS y_tid FROM t x, t y WHERE x.rid <> y.rid AND x.text = y.text",
)
_CUST = CHECKS["customer_acctbal"][1]
register("clean_customers", lambda spark, d: vio.clean_tuples(frame(spark, d, "customer"), _CUST), f"WITH {pairs_sql('customer')} SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM t x WHERE NOT EXISTS (SELECT 1 FROM t y WHERE x.rid <> y.rid AND x.c_acctbal = y.c_acctbal)")
register("violating_customers", lambda spark, d: vio.violating_tuples(frame(spark, d, "customer"), _CUST), f"WITH {pairs_sql('customer')} SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM t x WHERE EXISTS (SELECT 1 FROM t y WHERE x.rid <> y.rid AND x.c_acctbal = y.c_acctbal)")
register("top_offenders_supplier", lambda spark, d: vio.top_offenders(frame(spark, d, "supplier"), "not(x.s_nationkey = y.s_nationkey)", 10), f"WITH {pairs_sql('supplier')} SELECT CAST(x.rid - 1 AS BIGINT) AS tid, CAST(2 * count(*) AS BIGINT) AS times FROM t x, t y WHERE x.rid <> y.rid AND x.s_nationkey = y.s_nationkey GROUP BY x.rid ORDER BY times DESC, tid LIMIT 10")
for _q in ("events_order", "part_price_ge"):
    _t, _dc = CHECKS[_q]
    register(f"holds_{_q}", lambda spark, d, t=_t, dc=_dc: spark.createDataFrame([(vio.holds(sources.load(spark, d, t), dc),)], "holds boolean"), f"SELECT violations = 0 AS holds FROM ({check_sql(_t, _dc)})")


def _segments_sql(sets: str) -> str:
    return (
        "WITH c AS (SELECT o_orderstatus, o_orderpriority, o_custkey, count(*) AS n FROM orders GROUP BY ALL), "
        f"g AS (SELECT o_orderstatus, o_orderpriority, o_custkey, sum(n) AS n, GROUPING(o_orderstatus) AS a, GROUPING(o_orderpriority) AS b FROM c GROUP BY GROUPING SETS ({sets})) "
        "SELECT o_orderstatus, o_orderpriority, CAST(sum(n * (n - 1)) AS BIGINT) AS violations, CAST(sum(n) * (sum(n) - 1) AS BIGINT) AS pairs, round(sum(n * (n - 1)) / (sum(n) * (sum(n) - 1)), 12) AS g1 FROM g GROUP BY o_orderstatus, o_orderpriority, a, b"
    )


for _mode, _sets in {
    "rollup": "(o_orderstatus, o_orderpriority, o_custkey), (o_orderstatus, o_custkey), (o_custkey)",
    "cube": "(o_orderstatus, o_orderpriority, o_custkey), (o_orderstatus, o_custkey), (o_orderpriority, o_custkey), (o_custkey)",
    "sets": "(o_orderstatus, o_custkey), (o_orderpriority, o_custkey)",
}.items():
    register(f"segment_g1_{_mode}_orders", lambda spark, d, m=_mode: vio.segment_g1(sources.load(spark, d, "orders"), "not(x.o_custkey = y.o_custkey)", ["o_orderstatus", "o_orderpriority"], m).withColumn("g1", F.round("g1", 12)), _segments_sql(_sets))

# -- planted truth and wide views -------------------------------------------------------------------

_GEO = "SELECT c_custkey, c_nationkey, CASE WHEN c_custkey % 97 = 0 THEN (n_regionkey + 1) % 5 ELSE n_regionkey END AS n_regionkey FROM customer JOIN nation ON c_nationkey = n_nationkey"
register("planted_region", lambda spark, d: vio.check(sources.planted_region(spark, d), "not(x.c_nationkey = y.c_nationkey and x.n_regionkey != y.n_regionkey)").withColumn("g1", F.round("g1", 12)), check_sql(f"({_GEO})", "not(x.c_nationkey = y.c_nationkey and x.n_regionkey != y.n_regionkey)"))
register("planted_lang", lambda spark, d: vio.check(sources.planted_lang(spark, d), RULES["documents"][0]).withColumn("g1", F.round("g1", 12)), check_sql("(SELECT text, CASE WHEN doc_id % 101 = 0 THEN 'xx' ELSE lang END AS lang FROM documents)", RULES["documents"][0]))
_NULLS = PredicateSpace((AttrPair("c_nationkey", "c_nationkey", True),), (Attribute("c_nationkey", "long"),))
register(
    "planted_nulls", lambda spark, d: ev.dense(rank_encode(sources.planted_nulls(spark, d), _NULLS)),
    "WITH t AS (SELECT coalesce(nullif(c_nationkey, 7), -1) AS k, row_number() OVER () AS rid FROM customer) SELECT CAST(CASE WHEN x.k = y.k THEN 1 WHEN x.k > y.k THEN 2 ELSE 0 END AS BIGINT) AS w0, CAST(count(*) AS BIGINT) AS cnt FROM t x, t y WHERE x.rid <> y.rid GROUP BY 1",
)
TRUTH = {
    "documents": ["not(x.doc_id = y.doc_id)", "not(x.lang != y.lang and x.text = y.text)", "not(x.n_chars != y.n_chars and x.text = y.text)", "not(x.n_chars < y.n_chars and x.text = y.text)", "not(x.n_chars > y.n_chars and x.text = y.text)"],
    "customer_geo": ["not(x.c_custkey = y.c_custkey)", "not(x.c_nationkey = y.c_nationkey and x.n_regionkey != y.n_regionkey)", "not(x.c_nationkey = y.c_nationkey and x.n_regionkey < y.n_regionkey)", "not(x.c_nationkey = y.c_nationkey and x.n_regionkey > y.n_regionkey)"],
}


def _precision(spark: SparkSession, d: str, what: str, by: str) -> DataFrame:
    if what == "documents":
        got = disc.discover(sources.planted_lang(spark, d), "0.0001")
    else:
        got = disc.discover(sources.planted_region(spark, d).select("c_custkey", "c_nationkey", "n_regionkey", "c_mktsegment"), "0.001")
    return measures.precision_at_k(got, TRUTH[what], 10, by)


for _w in TRUTH:
    for _by in ("coverage", "succinctness", "g1"):
        register(f"precision_at_10_{_by}_{_w}", partial(_precision, what=_w, by=_by))

_GEO_FD = "not(x.n_name = y.n_name and x.r_name != y.r_name)"
for _v, _key in (("customer", "c_nationkey"), ("supplier", "s_nationkey")):
    register(
        f"wide_{_v}_geo_fd", lambda spark, d, v=_v: vio.check(getattr(sources, f"{v}_geo")(spark, d), _GEO_FD).withColumn("g1", F.round("g1", 12)),
        check_sql(f"(SELECT n_name, r_name FROM {_v} JOIN nation ON {_key} = n_nationkey JOIN region ON n_regionkey = r_regionkey)", _GEO_FD),
    )
_TRADE = "not(x.cust_nation = y.supp_nation and x.o_orderpriority = y.o_orderpriority and x.c_mktsegment != y.c_mktsegment)"
_TRADE_SQL = "(SELECT o_orderpriority, c_mktsegment, a.n_name AS cust_nation, b.n_name AS supp_nation FROM supplier JOIN nation b ON s_nationkey = b.n_nationkey JOIN lineitem ON s_suppkey = l_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation a ON c_nationkey = a.n_nationkey)"
register("wide_trade_pairs_shape", lambda spark, d: vio.check(sources.trade_pairs(spark, d), _TRADE).withColumn("g1", F.round("g1", 12)), check_sql(_TRADE_SQL, _TRADE))
_SALES = "not(x.l_orderkey = y.l_orderkey and x.o_custkey != y.o_custkey)"
register("wide_sales_fd", lambda spark, d: vio.check(sources.sales_wide(spark, d), _SALES).withColumn("g1", F.round("g1", 12)),
    "SELECT CAST(0 AS BIGINT) AS violations, CAST(count(*) * (count(*) - 1) AS BIGINT) AS pairs, 0.0::DOUBLE AS g1 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey")

# -- experiment workloads ---------------------------------------------------------------------------


def _rows_scaling(spark: SparkSession, d: str, t: str, sizes: tuple[int, ...]) -> DataFrame:
    out = []
    for n in sizes:
        df = sources.prefix(sources.load(spark, d, t, cols=[c for c, _ in columns(t)]), n)
        e = ev.collapsed(rank_encode(df, static_space(t)))
        out.append(ev.evidence_ratio(e).select(F.lit(n).alias("n_rows"), "distinct_evidence", "pairs"))
    return op.union_all(out)


def _rows_sql(t: str, sizes: tuple[int, ...]) -> str:
    out, cols = [], ", ".join(c for c, _ in columns(t))
    for n in sizes:
        e = evidence_sql(t, f"(SELECT {cols} FROM {t} ORDER BY {cols} LIMIT {n})")
        out.append(f"SELECT CAST({n} AS INTEGER) AS n_rows, CAST(count(*) AS BIGINT) AS distinct_evidence, CAST(sum(cnt) AS BIGINT) AS pairs FROM ({e})")
    return " UNION ALL ".join(out)


# Growing prefixes are the experiment itself.
for _t, _sizes in {"part": (250, 500, 1000), "events": (500, 1000, 2000), "lineitem": (1000, 2000, 4000)}.items():
    register(f"rows_scaling_{_t}", partial(_rows_scaling, t=_t, sizes=_sizes), _rows_sql(_t, _sizes))


def _attrs_scaling(spark: SparkSession, d: str, t: str, counts: tuple[int, ...], cols: list[str]) -> DataFrame:
    df, rows = sources.load(spark, d, t, cols=cols), []
    whole = build_space(df, cross=False)
    evidence = written(ev.collapsed(rank_encode(df, whole)), "attributes")  # made once: fewer attributes only merge its rows
    for k in counts:
        space = build_space(df.select(*cols[:k]), cross=False)
        rows.append((k, len(space.predicates), len(find_covers(ev.project(evidence, whole, space), space, "0"))))
    return spark.createDataFrame(rows, "attributes int, predicates int, dcs int")


def _attrs_sql(t: str, sets: list[list[str]], eps: str, label: str) -> str:
    out = []
    for i, cols in enumerate(sets):
        s = static_space(t, cols)
        out.append(f"SELECT CAST({i} AS INTEGER) AS at_, '{','.join(s.columns)}' AS cols, CAST({len(cols)} AS INTEGER) AS attributes, CAST({len(s.predicates)} AS INTEGER) AS predicates, (WITH {covers_cte(t, eps, cols)} SELECT CAST(count(*) AS INTEGER) FROM least) AS dcs")
    return f"SELECT {label}, predicates, dcs FROM ({' UNION ALL '.join(out)})"


for _t, _counts in {"part": (2, 3, 4, 5, 6), "customer": (2, 3, 4, 5), "lineitem": (2, 3, 4, 5)}.items():
    _cols = [c for c, _ in columns(_t)]
    register(f"attrs_scaling_{_t}", partial(_attrs_scaling, t=_t, counts=_counts, cols=_cols), _attrs_sql(_t, [_cols[:k] for k in _counts], "0", "attributes"))


def _draws(t: str, draws: int) -> list[list[str]]:
    """Twenty different combinations of a table's columns, of two to all of them."""
    import random

    names, rng, out = [c for c, _ in columns(t)], random.Random(7), []
    while len(out) < draws:
        some = sorted(rng.sample(names, rng.randint(2, len(names))), key=names.index)
        if some not in out:
            out.append(some)
    return out


def _predicate_scaling(spark: SparkSession, d: str, t: str, draws: int) -> DataFrame:
    rows = []
    for i, cols in enumerate(_draws(t, draws)):
        df = sources.load(spark, d, t, cols=cols)
        space = build_space(df, cross=False)
        rows.append((i, ",".join(cols), len(space.predicates), len(find_covers(ev.collapsed(rank_encode(df, space)), space, "0.01"))))
    return spark.createDataFrame(rows, "draw int, attributes string, predicates int, dcs int")


for _t in ("lineitem", "part"):
    register(f"predicate_scaling_{_t}", partial(_predicate_scaling, t=_t, draws=20), _attrs_sql(_t, _draws(_t, 20), "0.01", "at_ AS draw, cols AS attributes"))

EPS = ("0", "0.000001", "0.0001", "0.001", "0.01", "0.05", "0.1", "0.2")


def _eps_sweep(spark: SparkSession, d: str, t: str, implied: bool) -> DataFrame:
    """Constraints for growing budgets; the evidence is made once."""
    enc = encoded(spark, d, t)
    table = EvidenceTable.load(ev.collapsed(enc), enc.space)
    rows = []
    for eps in EPS:
        dcs = [enc.space.dc(c.mask) for c in find_covers(table, enc.space, eps)]
        rows.append((eps, len(remove_implied(dcs)) if implied else len(dcs)))
    return spark.createDataFrame(rows, f"eps string, {'irreducible' if implied else 'minimal'} int")


def _symbol_sweep(spark: SparkSession, d: str, t: str) -> DataFrame:
    enc = encoded(spark, d, t)
    table = EvidenceTable.load(ev.collapsed(enc), enc.space)
    return spark.createDataFrame([(k, len(find_covers(table, enc.space, "0.01", max_symbols=k))) for k in range(2, 11)], "max_symbols int, dcs int")


for _t in ("documents", "part", "customer"):
    register(f"eps_sweep_{_t}", partial(_eps_sweep, t=_t, implied=False), " UNION ALL ".join(f"SELECT '{e}' AS eps, (WITH {covers_cte(_t, e)} SELECT CAST(count(*) AS INTEGER) FROM least) AS minimal" for e in EPS))
    register(f"eps_sweep_irreducible_{_t}", partial(_eps_sweep, t=_t, implied=True))
    register(f"symbol_sweep_{_t}", partial(_symbol_sweep, t=_t), f"WITH s AS ({measured_sql(_t, '0.01')}) SELECT CAST(k AS INTEGER) AS max_symbols, CAST((SELECT count(*) FROM s WHERE symbols <= k) AS INTEGER) AS dcs FROM range(2, 11) r(k)")


def _touched(spark: SparkSession, d: str) -> DataFrame:
    rows = []
    for t in ("documents", "customer"):
        r = baselines.sample_and_refine(encoded(spark, d, t))
        rows.append((t, r.touched, r.pairs, r.touched_fraction, r.rounds))
    return spark.createDataFrame(rows, "table_name string, touched long, pairs long, fraction double, rounds int")


register("touched_fraction_refine", _touched)
register("presumed_split_customer", lambda spark, d: _split(spark, encoded(spark, d, "customer")))


def _split(spark: SparkSession, enc: Encoded) -> DataFrame:
    likely, rest = split_by_satisfaction(enc.space, pli.satisfied_map(enc), "measured")
    return spark.createDataFrame([(str(p), p in likely) for p in sorted(likely | rest, key=str)], "predicate string, presumed boolean")


# -- operators around the methods ---------------------------------------------------------------------

register("project_documents", lambda spark, d: op.project(sources.load(spark, d, "documents"), ["doc_id", "n_chars"], n_text="length(text)"), "SELECT doc_id, n_chars, CAST(length(text) AS INTEGER) AS n_text FROM documents")
register("where_orders", lambda spark, d: op.where(sources.load(spark, d, "orders", cols=["o_orderkey", "o_orderstatus"]), "o_orderstatus = 'F'"), "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderstatus = 'F'")
for _h in ("broadcast", "shuffle_hash", "merge"):
    register(
        f"cluster_join_{_h}",
        lambda spark, d, h=_h: op.cluster_join(sources.load(spark, d, "customer").select("c_custkey", F.col("c_nationkey").alias("k")), sources.load(spark, d, "nation").select(F.col("n_nationkey").alias("k"), "n_name"), ["k"], h).select("c_custkey", "n_name"),
        "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey",
    )
_XY = "SELECT CAST(x.n_nationkey AS BIGINT) AS a, CAST(y.n_nationkey AS BIGINT) AS b FROM nation x, nation y WHERE "
_pick = lambda df: df.select(F.col("x.n_nationkey").cast("long").alias("a"), F.col("y.n_nationkey").cast("long").alias("b"))
register("ordered_pairs_nation", lambda spark, d: _pick(op.ordered_pairs(sources.load(spark, d, "nation"), "n_nationkey")), _XY + "x.n_nationkey <> y.n_nationkey")
register("half_pairs_nation", lambda spark, d: _pick(op.half_pairs(sources.load(spark, d, "nation"), "n_nationkey")), _XY + "x.n_nationkey < y.n_nationkey")
register("pair_join_nation", lambda spark, d: _pick(op.pair_join(sources.load(spark, d, "nation"), sources.load(spark, d, "nation"), F.col("x.n_regionkey") > F.col("y.n_regionkey"))), _XY + "x.n_regionkey > y.n_regionkey")
register("grid_join_nation", lambda spark, d: _pick(op.grid_join(sources.load(spark, d, "nation"), sources.load(spark, d, "nation"), F.col("x.n_regionkey") > F.col("y.n_regionkey"), 3, 2)), _XY + "x.n_regionkey > y.n_regionkey")
register(
    "range_join_supplier",
    lambda spark, d: op.range_join(sources.load(spark, d, "supplier").select("s_suppkey", "s_acctbal"), sources.load(spark, d, "nation").select("n_nationkey", (F.col("n_nationkey") * 300.0).alias("limit_")), "s_acctbal", "limit_", 500).select("s_suppkey", "n_nationkey"),
    "SELECT s_suppkey, n_nationkey FROM supplier, nation WHERE s_acctbal > n_nationkey * 300.0",
)
register(
    "interval_join_events",
    lambda spark, d: op.interval_join(*[sources.load(spark, d, "events").select("event_id", "user_id", "ts")] * 2, "user_id", "ts", 3600).filter("x.event_id <> y.event_id").select(F.col("x.event_id").alias("a"), F.col("y.event_id").alias("b")),
    "SELECT x.event_id AS a, y.event_id AS b FROM events x, events y WHERE x.user_id = y.user_id AND x.event_id <> y.event_id AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL 3600 SECOND",
)
register("nearest_by_rank_events", lambda spark, d: op.nearest_by_rank(sources.load(spark, d, "events"), ["user_id"], ["event_id"], "value").select("event_id", "before", "after"), "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
register("previous_value_events", lambda spark, d: op.previous_value(sources.load(spark, d, "events"), ["user_id"], ["event_id"], "value").select("event_id", "previous"), "SELECT event_id, lag(value) OVER (PARTITION BY user_id ORDER BY event_id) AS previous FROM events")
register("dc_join_customer", lambda spark, d: op.dc_join(frame(spark, d, "customer"), _CUST).select(F.col("x.c_custkey").alias("a"), F.col("y.c_custkey").alias("b")), "SELECT x.c_custkey AS a, y.c_custkey AS b FROM customer x, customer y WHERE x.c_acctbal = y.c_acctbal AND x.c_custkey <> y.c_custkey")
register("cardinality_customer", lambda spark, d: op.cardinality(frame(spark, d, "customer")), "SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{c}' AS \"column\", CAST(count(DISTINCT {c}) AS BIGINT) AS distinct_values FROM customer" for c, _ in columns("customer")) + ")")
register("cardinality_approx_customer", lambda spark, d: op.cardinality(frame(spark, d, "customer"), approx=True))
register("common_predicates_part", lambda spark, d: op.common_predicates(ev.dense(encoded(spark, d, "part")), ["w0"]), f"SELECT bit_and(w0) AS all_w0, bit_or(w0) AS some_w0, bit_xor(w0) AS odd_w0 FROM ({evidence_sql('part')})")
register("prefix_counts_part", lambda spark, d: op.prefix_counts(sources.load(spark, d, "part"), "p_size"), "SELECT value, n, CAST(coalesce(sum(n) OVER (ORDER BY value ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before FROM (SELECT p_size AS value, count(*) AS n FROM part GROUP BY p_size)")
register("ntile_customer", lambda spark, d: op.ntile(sources.load(spark, d, "customer", cols=["c_custkey", "c_acctbal"]), ["c_acctbal", "c_custkey"], 7).select("c_custkey", "tile"), "SELECT c_custkey, CAST(ntile(7) OVER (ORDER BY c_acctbal, c_custkey) AS INTEGER) AS tile FROM customer")
register("blocks_orders", lambda spark, d: op.blocks(frame(spark, d, "orders"), ["o_totalprice", "o_orderkey"], 8).groupBy("block").agg(F.count("*").alias("n"), F.min("o_totalprice").alias("low")), f"SELECT CAST(floor(t * 8 / (SELECT count(*) FROM orders)) AS INTEGER) AS block, count(*) AS n, min(o_totalprice) AS low FROM (SELECT *, row_number() OVER (ORDER BY o_totalprice, o_orderkey) - 1 AS t FROM {frame_sql('orders')}) GROUP BY 1")
register("pair_count_orders", lambda spark, d: sources.load(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).agg(op.pair_count("n").cast("long").alias("pairs")), "SELECT CAST(sum(n * (n - 1)) AS BIGINT) AS pairs FROM (SELECT count(*) AS n FROM orders GROUP BY o_custkey)")
register("same_result_engines", lambda spark, d: op.same_result(ev.dense(e := encoded(spark, d, "customer")), ev.collapsed(e)), "SELECT CAST(0 AS BIGINT) AS w0, CAST(0 AS BIGINT) AS cnt, '' AS side WHERE false")
register("derived_dates_orders", lambda spark, d: op.project(sources.load(spark, d, "orders"), ["o_orderkey"], y="year(o_orderdate)", us="unix_micros(cast(o_orderdate as timestamp))", m="cast(date_trunc('month', o_orderdate) as string)"), "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, epoch_us(o_orderdate) AS us, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d %H:%M:%S') AS m FROM orders")
register("derived_json_events", lambda spark, d: op.project(sources.load(spark, d, "events"), ["event_id"], k="cast(get_json_object(props, '$.k') as int)"), "SELECT event_id, CAST(regexp_extract(props, '-?[0-9]+') AS INTEGER) AS k FROM events")
register("derived_json_fields_events", lambda spark, d: op.project(sources.load(spark, d, "events"), ["event_id"], k="from_json(props, 'k int').k", j="to_json(named_struct('event_type', event_type, 'user_id', user_id))"), """SELECT event_id, CAST(regexp_extract(props, '-?[0-9]+') AS INTEGER) AS k, '{"event_type":"' || event_type || '","user_id":' || user_id || '}' AS j FROM events""")
register("derived_strings_customer", lambda spark, d: op.project(sources.load(spark, d, "customer"), ["c_custkey"], low="lower(trim(c_name))", both="concat_ws('|', c_mktsegment, c_name)", bare="regexp_replace(c_name, '[0-9]+', '#')", far="levenshtein(c_name, c_mktsegment)", digest="md5(c_name)"), "SELECT c_custkey, lower(trim(c_name)) AS low, concat_ws('|', c_mktsegment, c_name) AS \"both\", regexp_replace(c_name, '[0-9]+', '#', 'g') AS bare, CAST(levenshtein(c_name, c_mktsegment) AS INTEGER) AS far, md5(c_name) AS digest FROM customer")
register("derived_array_embeddings", lambda spark, d: op.project(sources.load(spark, d, "embeddings"), ["vec_id"], e1="cast(element_at(embedding, 1) as double)", n="size(embedding)"), "SELECT vec_id, CAST(embedding[1] AS DOUBLE) AS e1, CAST(len(embedding) AS INTEGER) AS n FROM embeddings")
register("derived_hash_documents", lambda spark, d: op.project(sources.load(spark, d, "documents"), ["doc_id"], h="sha2(text, 256)"), "SELECT doc_id, sha256(text) AS h FROM documents")
register("derived_bits_lineitem", lambda spark, d: op.project(sources.load(spark, d, "lineitem").distinct(), ["l_orderkey", "l_linenumber"], code="(l_linenumber << 2) | (l_orderkey & 3)", x="l_orderkey div 7", y="l_orderkey % 7").distinct(), "SELECT DISTINCT l_orderkey, l_linenumber, (l_linenumber << 2) | (l_orderkey & 3) AS code, l_orderkey // 7 AS x, l_orderkey % 7 AS y FROM lineitem")


def _udfs(spark: SparkSession, d: str) -> DataFrame:
    from .functions import dc_negate, dc_symbols

    texts = spark.createDataFrame([("x.a = y.a and x.b < y.b",)], "t string")
    return texts.select(dc_negate("t").alias("negated"), dc_symbols(F.concat(F.lit("not("), "t", F.lit(")"))).alias("symbols"))


register("udf_text", _udfs, "SELECT 'x.a != y.a or x.b >= y.b' AS negated, CAST(4 AS INTEGER) AS symbols")


def _udtf(spark: SparkSession, d: str) -> DataFrame:
    from .functions import register as functions

    functions(spark)
    return spark.sql("SELECT position, op FROM dc_predicate_space('a long, b string')")


register("udtf_predicate_space", _udtf, "SELECT CAST(p AS INTEGER) AS position, o AS op FROM (VALUES (0, '='), (1, '!='), (2, '<'), (3, '<='), (4, '>'), (5, '>='), (6, '='), (7, '!=')) v(p, o)")

# -- streaming -----------------------------------------------------------------------------------

_W = {"tumbling": ("1 hour", None), "sliding": ("1 hour", "30 minutes")}


def _streamed(spark: SparkSession, plan: DataFrame, mode: str = "complete") -> DataFrame:
    """Runs a stream over what is there and returns its result table."""
    import uuid

    from .storage import shared_dir

    name = f"s_{uuid.uuid4().hex}"
    q = plan.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", f"{shared_dir(spark)}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


for _k, (_size, _slide) in _W.items():
    _starts = "SELECT time_bucket(INTERVAL '1 hour', ts) AS start, user_id FROM events" if _slide is None else "SELECT time_bucket(INTERVAL '30 minutes', ts) - i * INTERVAL '30 minutes' AS start, user_id FROM events, range(0, 2) r(i)"
    register(
        f"stream_key_monitor_{_k}_events",
        lambda spark, d, size=_size, slide=_slide: streaming.violations_by_window(_streamed(spark, streaming.key_groups(streaming.read_events(spark, d), ["user_id"], size, slide))).filter("violations > 0").select(F.unix_micros("start").alias("start"), "violations"),
        f"SELECT epoch_us(start) AS start, CAST(sum(n * (n - 1)) AS BIGINT) AS violations FROM (SELECT start, user_id, count(*) AS n FROM ({_starts}) GROUP BY ALL) GROUP BY start HAVING sum(n * (n - 1)) > 0",
    )
register(
    "stream_key_monitor_session_events",
    lambda spark, d: streaming.violations_by_window(_streamed(spark, streaming.session_groups(streaming.read_events(spark, d), ["user_id"], "6 hours"))).agg(F.sum("violations").alias("violations")),
    "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT CAST(sum(n * (n - 1)) AS BIGINT) AS violations FROM (SELECT count(*) AS n FROM s GROUP BY user_id, k)",
)
register(
    "stream_fd_monitor_events",
    lambda spark, d: _streamed(spark, streaming.fd_monitor(streaming.read_events(spark, d), "user_id", "event_type"), "append").groupBy("user_id").agg(F.sum("new_violations").alias("violations")),
    "SELECT x.user_id, CAST(count(*) FILTER (WHERE x.event_type <> y.event_type) AS BIGINT) AS violations FROM events x JOIN events y ON x.user_id = y.user_id GROUP BY x.user_id",
)
register(
    "stream_order_violations_events",
    lambda spark, d: _streamed(spark, streaming.order_violations(streaming.read_events(spark, d), streaming.read_events(spark, d), "user_id", "ts", "value"), "append").agg(F.count("*").alias("violations")),
    "SELECT count(*) AS violations FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 1 HOUR AND y.value < x.value",
)
register(
    "stream_dedup_events",
    lambda spark, d: _streamed(spark, streaming.drop_duplicate_keys(streaming.read_events(spark, d), ["event_id"]), "append").agg(F.count("*").alias("n")),
    "SELECT count(DISTINCT event_id) AS n FROM events",
)


def _stream_evidence(spark: SparkSession, d: str) -> DataFrame:
    keep = streaming.EvidenceStream(static_space("events"))
    rows = assign_tid(frame(spark, d, "events"))
    for k in range(3):  # three micro-batches, as foreachBatch would hand them over
        keep.update(rows.filter(F.col("tid") % 3 == k), k)
    return keep.evidence


register("stream_evidence_events", _stream_evidence, evidence_sql("events"))


def entry(spark: SparkSession, folder: str) -> DataFrame:
    """Flagship: approximate constraints of the customer table, ranked by coverage."""
    return disc.discover(sources.load(spark, folder, "customer"), "0.01", rank_by="coverage")


__all__ = ["ORACLES", "QUERIES", "entry"]
