"""Registered queries, one per method, variant, baseline, measure, workload or operator, and their SQL where there is any."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import measures as V
from ..functions.sqlapi import register_sql
from ..operators import baselines, bounds, classify, info, lattice, pairs, search, significance, tuning
from ..operators.layout import Dataset, bind
from ..sources.durable import settled, shared_dir
from ..sources import encoders, synth
from ..sources import tables as S
from ..streaming import windows
from . import fixtures as X
from . import oracle as O

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
ALPHA, BETA = 0.2, 0.8
M = len(X.LINE_BITS)
WORD_M = len(X.WORDS) + 1


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


def r6(c: str | Column) -> Column:
    return V.rounded(F.col(c) if isinstance(c, str) else c)


def mask_of(*names: str) -> int:
    at = [n for n, _ in X.LINE_BITS]
    return sum(1 << at.index(n) for n in names)


P3, P4, P5 = ([0, 3, 10], [1, 5, 7, 11], [2, 6, 8, 9, 12])


def found(sets: DataFrame) -> DataFrame:
    return sets.select("mask", "size", r6("c").alias("c"))

# ---- measures


@query(f"{O.lattice(O.LINES, M, 1)} SELECT f::INT AS feature, coalesce((SELECT n FROM cells WHERE cells.m = fm AND cell = fm), 0)::BIGINT AS ones, round(c.h, 6) + 0.0 AS h FROM feats JOIN c ON c.m = fm")
def feature_marginals(spark: SparkSession, d: str) -> DataFrame:
    return X.lines(spark, d).catalogue().select("feature", "ones", r6("h").alias("h"))


@query(O.LINES)
def condensed_codes(spark: SparkSession, d: str) -> DataFrame:
    return X.lines(spark, d).codes.select("code", "w")


@query(f"{O.lattice(O.LINES, M, 3)} SELECT m AS mask, size, round(h, 6) + 0.0 AS h FROM c")
def joint_entropy_sets(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return info.entropy(ds, info.all_sets(ds, [1, 2, 3])).select("mask", "size", r6("h").alias("h"))


@query(f"{O.lattice(O.LINES, M, 2)} SELECT a.f::INT AS y, b.f::INT AS x, round(greatest(p.h - cx.h, 0), 6) + 0.0 AS h_given FROM feats a JOIN feats b ON a.f <> b.f JOIN c p ON p.m = a.fm | b.fm JOIN c cx ON cx.m = b.fm")
def conditional_entropy(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    out = info.conditional_entropy(ds, [([y], [x]) for y in range(M) for x in range(M) if x != y])
    return out.select(F.get("y", F.lit(0)).alias("y"), F.get("x", F.lit(0)).alias("x"), r6(F.greatest(F.col("h_given"), F.lit(0.0))).alias("h_given"))


@query(f"{O.lattice(O.LINES, M, 3)}, t(x, both_) AS (VALUES (1, 1025), (8, 1032), (9, 1033)) SELECT x::BIGINT AS x, round((y.h - (b.h - cx.h)) / y.h, 6) + 0.0 AS reduction FROM t JOIN c b ON b.m = both_ JOIN c cx ON cx.m = x JOIN c y ON y.m = 1024")
def relative_reduction(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return info.relative_reduction(ds, [10], [[0], [3], [0, 3]]).select(ds.mask(F.col("x")).alias("x"), r6("reduction").alias("reduction"))


@query(f"{O.lattice(O.LINES, M, 5)} SELECT size AS k, round(avg(h / size), 6) + 0.0 AS rate, true AS falls FROM c WHERE (m & 4932) = m GROUP BY 1")
def entropy_rate_profile(spark: SparkSession, d: str) -> DataFrame:
    return info.entropy_rate_profile(X.lines(spark, d), P5).select("k", r6("rate").alias("rate"), "falls")


@query(f"""WITH b AS (SELECT {", ".join(f"CAST({e} AS INT) AS {n}" for n, e in X.LINE_BITS[:5])} FROM lineitem), cells AS (SELECT grouping(qty, disc, tax, status, ret) AS g, count(*)::BIGINT AS n FROM b GROUP BY ROLLUP (qty, disc, tax, status, ret))
 SELECT (5 - bit_count(g))::INT AS k, round(greatest(log2(sum(n)) - sum(n * log2(n)) / sum(n), 0), 6) + 0.0 AS h FROM cells GROUP BY 1""")
def rollup_prefix_entropy(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    names = [f.name for f in ds.features[:5]]
    cells = ds.wide().rollup(*names).agg(F.grouping_id(*names).alias("g"), F.sum("w").alias("n"))
    h = cells.groupBy("g").agg(V.entropy_of(F.col("n"), ds.rows).alias("h"))
    return h.select((F.lit(5) - F.bit_count("g")).cast("int").alias("k"), r6(F.greatest(F.col("h"), F.lit(0.0))).alias("h"))


@query(f"{O.lattice(O.LINES, M, 4)} SELECT a.m AS mask, (b.m - a.m)::BIGINT AS added, round(greatest(b.c - a.c, 0), 6) + 0.0 AS gain FROM c a JOIN c b ON a.size = 3 AND b.size = 4 AND (a.m & b.m) = a.m")
def added_information(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    asked = [(s, x) for s in combinations(range(M), 3) for x in range(M) if x not in s]
    out = info.added_information(ds, asked)
    return out.select(ds.mask(F.col("members")).alias("mask"), ds.mask(F.array("x")).alias("added"), r6(F.greatest(F.col("gain"), F.lit(0.0))).alias("gain"))


_F = "CASE WHEN {k} <= 0 THEN 0 ELSE {k} / {n}::DOUBLE * log2({n} / {k}::DOUBLE) END"


def _counts(spark: SparkSession, d: str, *keys: str) -> DataFrame:
    """k lines of each key, and their total."""
    n = S.table(spark, d, "lineitem").groupBy(*keys).agg(F.count(F.lit(1)).alias("k"))
    return n.join(F.broadcast(n.agg(F.sum("k").alias("total"))))


@query(f"WITH t AS (SELECT l_suppkey AS supplier, count(*)::BIGINT AS k, (SELECT count(*) FROM lineitem)::BIGINT AS total FROM lineitem GROUP BY 1) SELECT supplier, total, k, round({_F.format(k='k', n='total')}, 6) + 0.0 AS f, round({_F.format(k='(total - k)', n='total')}, 6) + 0.0 AS f_rest FROM t")
def f_terms(spark: SparkSession, d: str) -> DataFrame:
    """The terms of each supplier's share of the lines."""
    t = V.f_table(_counts(spark, d, "l_suppkey"), "l_suppkey")
    return t.select(F.col("l_suppkey").alias("supplier"), "total", "k", r6("f").alias("f"), r6("f_rest").alias("f_rest"))


@query(f"""WITH c AS (SELECT DISTINCT n, k FROM (SELECT count(*)::DOUBLE AS k, (SELECT count(*) FROM lineitem)::DOUBLE AS n FROM lineitem GROUP BY l_suppkey)),
 t AS (SELECT n, k, {_F.format(k="k", n="n")} AS f, {_F.format(k="(n - k)", n="n")} AS fr, k * ({_F.format(k="1", n="n")} + {_F.format(k="(n - 1)", n="n")}) AS units FROM c),
 p AS (SELECT a.n, b.f - a.f AS rise, {_F.format(k="(b.k - a.k)", n="a.n")} AS fd, {_F.format(k="(a.n - (b.k - a.k))", n="a.n")} AS fr FROM t a JOIN t b ON a.k <= b.k)
 SELECT n::BIGINT AS total, 1 AS rule, count(*)::BIGINT AS cases, count(*) FILTER (rise > fd + 1e-9 OR rise < -fr - 1e-9)::BIGINT AS bad FROM p GROUP BY 1
 UNION ALL SELECT n::BIGINT, 2, count(*)::BIGINT, count(*) FILTER (f + fr > units + 1e-9)::BIGINT FROM t GROUP BY 1""")
def f_inequality_violations(spark: SparkSession, d: str) -> DataFrame:
    """Both inequalities of f, over all cases of the different counts of lines that suppliers have."""
    return V.f_cases(_counts(spark, d, "l_suppkey")).groupBy("total", "rule").agg(F.count(F.lit(1)).alias("cases"), F.count_if("bad").alias("bad"))


# ---- pairs


def _pairs(ds: Dataset) -> DataFrame:
    return pairs.pair_stats(ds).select("i", "j", "n11", "ham", r6("mi").alias("mi"))


_PAIRS_OUT = " SELECT i::INT AS i, j::INT AS j, n11, ham, round(mi, 6) + 0.0 AS mi FROM pairs"


@query(f"{O.lattice(O.LINES, M, 2)} {O.PAIRS} {_PAIRS_OUT}")
def pair_stats(spark: SparkSession, d: str) -> DataFrame:
    return _pairs(X.lines(spark, d))


@query(f"{O.lattice(O.EVENTS, 6, 2)} {O.PAIRS} {_PAIRS_OUT}")
def pair_mi_events(spark: SparkSession, d: str) -> DataFrame:
    return _pairs(X.events(spark, d))


@query(f"{O.lattice(O.WORDS, WORD_M, 2)} {O.PAIRS} {_PAIRS_OUT}")
def word_presence_pairs(spark: SparkSession, d: str) -> DataFrame:
    return _pairs(X.words(spark, d))


@query(f"""WITH one AS (SELECT DISTINCT user_id, date_trunc('day', ts) AS day, list_position({list(X.KINDS)!r}, event_type)::INT - 1 AS f FROM events WHERE event_type IN ({", ".join(map(repr, X.KINDS))}))
 SELECT a.f AS i, b.f AS j, count(*)::BIGINT AS n11 FROM one a JOIN one b ON a.user_id = b.user_id AND a.day = b.day AND a.f < b.f GROUP BY 1, 2""")
def pair_transactions(spark: SparkSession, d: str) -> DataFrame:
    e = S.table(spark, d, "events").where(F.col("event_type").isin(*X.KINDS))
    items = F.array_position(F.array(*map(F.lit, X.KINDS)), F.col("event_type")).cast("int") - 1
    rows = e.select(F.struct("user_id", F.date_trunc("day", "ts").alias("day")).alias("row"), items.alias("item"))
    n = rows.select("row").distinct().count()
    return pairs.pair_stats_sparse(rows, "row", "item", n, unmet=False).select("i", "j", "n11")


@query(f"{O.lattice(O.LINES, M, 3)} SELECT m AS mask, round(c, 6) + 0.0 AS c FROM c WHERE size = 3")
def multi_information_triples(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return info.multi_information(ds, info.all_sets(ds, [3])).select("mask", r6("c").alias("c"))


@query(f"{O.lattice(O.WORDS, WORD_M, 3)} SELECT m AS mask, size, CASE WHEN c >= 0.7 - 1e-9 THEN 'strong' WHEN c <= 0.4 + 1e-9 THEN 'weak' ELSE 'middle' END AS label FROM c")
def weak_strong_labels(spark: SparkSession, d: str) -> DataFrame:
    ds = X.words(spark, d)
    return lattice.classify(info.multi_information(ds, info.all_sets(ds, [1, 2, 3])), 0.4, 0.7).select("mask", "size", "label")


@query(f"{O.lattice(O.WORDS, WORD_M, 2)} {O.PAIRS}, e AS (SELECT i, j FROM pairs WHERE mi > 0.4 + 1e-9 UNION ALL SELECT j, i FROM pairs WHERE mi > 0.4 + 1e-9) SELECT i::INT AS feature, string_agg(j::VARCHAR, ',' ORDER BY j) AS conflicts FROM e GROUP BY 1")
def conflict_lists(spark: SparkSession, d: str) -> DataFrame:
    return pairs.conflict_lists(pairs.pair_stats(X.words(spark, d)), 0.4).select("feature", F.array_join("conflicts", ",").alias("conflicts"))


# ---- bounds


@query(f"""{O.lattice(O.LINES, M, 4)} {O.PAIRS}, hs AS (SELECT f, fm, c.h FROM feats JOIN c ON c.m = fm)
 SELECT s.m AS mask, round(sum(p.mi) / (max(s.size) - 1), 6) + 0.0 AS lb, round(max(t.h) - max(p.h2), 6) + 0.0 AS ub FROM c s JOIN (SELECT s.m, sum(hs.h) AS h FROM c s JOIN hs ON s.m & fm <> 0 GROUP BY 1) t ON t.m = s.m
 JOIN pairs p ON (s.m & (1 << p.i)) <> 0 AND (s.m & (1 << p.j)) <> 0 WHERE s.size IN (3, 4) GROUP BY 1""")
def bounds_pairwise(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return bounds.pairwise(ds, info.all_sets(ds, [3, 4]), pairs.pair_stats(ds)).select("mask", r6("lb_pair").alias("lb"), r6("ub_pair").alias("ub"))


_U = "(1 / k * log2(k) + (k - 1) / k * log2(k / (k - 1)))"
_COIN = "(CASE WHEN {d} <= 0 OR {d} >= k THEN 0 ELSE -({d} / k * log2({d} / k) + (k - {d}) / k * log2((k - {d}) / k)) END)"


def _adding_sql(step: str, floor: str) -> str:
    return f"""{O.lattice(O.LINES, M, 4)} {O.PAIRS}, ham AS (SELECT i, j, ham FROM pairs UNION ALL SELECT j, i, ham FROM pairs),
 g AS (SELECT a.m, f.f AS x, a.c, x.h, min({step}) AS d FROM c a JOIN feats f ON (a.m & f.fm) = 0 JOIN c x ON x.m = f.fm JOIN ham ON ham.i = f.f AND (a.m & (1 << ham.j)) <> 0 CROSS JOIN k WHERE a.size = 3 GROUP BY 1, 2, 3, 4)
 SELECT m AS mask, x::INT AS x, round(greatest(c + h - d, {floor}), 6) + 0.0 AS lb, round(c + h, 6) + 0.0 AS ub FROM g"""


def _adding(spark: SparkSession, d: str, form: str) -> DataFrame:
    ds = X.lines(spark, d)
    c = info.multi_information(ds, info.all_sets(ds, [3])).select(F.col("members").alias("parent"), "mask", F.col("c").alias("lo"), F.col("c").alias("hi"))
    grown = c.withColumn("x", F.explode(F.sequence(F.lit(0), F.lit(M - 1)))).where(~F.array_contains("parent", F.col("x")))
    return bounds.adding(ds, grown, pairs.pair_stats(ds), form).select("mask", "x", r6("lb_add").alias("lb"), r6("ub_add").alias("ub"))


@query(_adding_sql(f"ham * {_U}", "0"))
def bounds_adding(spark: SparkSession, d: str) -> DataFrame:
    return _adding(spark, d, "paper")


@query(_adding_sql(_COIN.format(d="ham"), "c"))
def bounds_adding_tight(spark: SparkSession, d: str) -> DataFrame:
    return _adding(spark, d, "tight")


@query(f"""{O.lattice(O.WORDS, WORD_M, 3)} {O.PAIRS}, ham AS (SELECT i, j, ham FROM pairs UNION ALL SELECT j, i, ham FROM pairs)
 SELECT a.m AS old_mask, b.m AS new_mask, round(greatest(a.c + hn.h - ho.h - ham.ham * {_U}, 0), 6) + 0.0 AS lb, round(a.c + hn.h - ho.h + ham.ham * {_U}, 6) + 0.0 AS ub
 FROM c a JOIN c b ON a.size = 3 AND b.size = 3 AND bit_count(a.m & b.m) = 2 JOIN feats fo ON fo.fm = a.m & ~b.m JOIN feats fn ON fn.fm = b.m & ~a.m JOIN c ho ON ho.m = fo.fm JOIN c hn ON hn.m = fn.fm JOIN ham ON ham.i = fo.f AND ham.j = fn.f CROSS JOIN k
 WHERE fo.fm > (a.m & b.m) AND fn.fm > (a.m & b.m)""")
def bounds_replacing(spark: SparkSession, d: str) -> DataFrame:
    ds = X.words(spark, d)
    c = info.multi_information(ds, info.all_sets(ds, [3])).select(F.expr("slice(members, 1, 2)").alias("prefix"), F.element_at("members", -1).alias("old"), F.col("mask").alias("old_mask"), F.col("c").alias("lo"), F.col("c").alias("hi"))
    new = c.select("prefix", F.col("old").alias("new"), F.col("old_mask").alias("new_mask"))
    out = bounds.replacing(ds, c.join(new, "prefix").where("old <> new"), pairs.pair_stats(ds))
    return out.select("old_mask", "new_mask", r6("lb_rep").alias("lb"), r6("ub_rep").alias("ub"))


@query(f"""{O.lattice(O.WORDS, WORD_M, 3)} {O.PAIRS}, b AS (SELECT s.m, sum(p.mi) / 2 AS lb, (SELECT sum(o.h) FROM c o WHERE o.size = 1 AND o.m & s.m <> 0) - max(p.h2) AS ub FROM c s JOIN pairs p ON (s.m & (1 << p.i)) <> 0 AND (s.m & (1 << p.j)) <> 0 WHERE s.size = 3 GROUP BY s.m)
 SELECT m AS mask, (CASE WHEN lb >= 0.7 - 1e-9 THEN 1 WHEN lb > 0.4 + 1e-9 AND ub >= 0.7 - 1e-9 THEN 2 WHEN lb > 0.4 + 1e-9 THEN 3 WHEN ub <= 0.4 + 1e-9 THEN 4 WHEN ub < 0.7 - 1e-9 THEN 5 ELSE 6 END)::INT AS "case" FROM b""")
def bound_cases(spark: SparkSession, d: str) -> DataFrame:
    ds = X.words(spark, d)
    b = bounds.pairwise(ds, info.all_sets(ds, [3]), pairs.pair_stats(ds))
    return b.select("mask", bounds.decide(F.col("lb_pair"), F.col("ub_pair"), 0.4, 0.7).cast("int").alias("case"))


def _intervals(ds: Dataset) -> DataFrame:
    """kind, c, lb, ub: what each bound says of all triples and quadruples."""
    p = pairs.pair_stats(ds)
    c = settled(info.multi_information(ds, info.all_sets(ds, [2, 3, 4])).select("members", "size", "mask", "c"), "c")
    took = lambda df, kind, lb, ub: df.select(F.lit(kind).alias("kind"), "c", F.col(lb).alias("lb"), F.col(ub).alias("ub"))
    out = took(bounds.pairwise(ds, c.where("size > 2"), p), "pair", "lb_pair", "ub_pair")
    par = c.where("size < 4").select(F.col("members").alias("parent"), F.col("c").alias("lo"), F.col("c").alias("hi"))
    grown = c.where("size > 2").select("members", "c", F.explode("members").alias("x")).withColumn("parent", F.array_remove("members", F.col("x"))).join(par, "parent")
    s = c.where("size > 2").select(F.expr("slice(members, 1, size - 1)").alias("prefix"), F.element_at("members", -1).alias("last"), "c")
    swapped = s.select("prefix", F.col("last").alias("old"), F.col("c").alias("lo"), F.col("c").alias("hi")).join(s.withColumnRenamed("last", "new"), "prefix").where("old <> new")
    for form in ("paper", "tight"):
        out = out.unionByName(took(bounds.adding(ds, grown, p, form), f"adding {form}", "lb_add", "ub_add"))
        out = out.unionByName(took(bounds.replacing(ds, swapped, p, form), f"replacing {form}", "lb_rep", "ub_rep"))
    return out.unionByName(took(bounds.submodular(c.where("size > 2"), c), "submodular", "lb_sub", "c"))


def _violations(ds: Dataset) -> DataFrame:
    """kind, cases, bad: how many intervals of each bound there are, and how many the multi-information lies outside of."""
    out = (F.col("c") < F.col("lb") - 1e-9) | (F.col("c") > F.col("ub") + 1e-9)
    return _intervals(ds).groupBy("kind").agg(F.count(F.lit(1)).alias("cases"), F.count(F.when(out, 1)).alias("bad"))


@query(O.violations(O.LADDER, 12))
def bound_violations(spark: SparkSession, d: str) -> DataFrame:
    return _violations(X.ladder(spark, d))


@query(O.violations(O.WORDS, WORD_M))
def bound_violations_words(spark: SparkSession, d: str) -> DataFrame:
    return _violations(X.words(spark, d))


@query(f"""{O.lattice(O.WORDS, WORD_M, 3)} SELECT s.m AS mask, round(greatest(max(x.c + y.c - coalesce(z.c, 0)), 0), 6) + 0.0 AS lb FROM c s JOIN feats fx ON (s.m & fx.fm) <> 0 JOIN feats fy ON (s.m & fy.fm) <> 0 AND fx.f < fy.f
 JOIN c x ON x.m = s.m - fx.fm JOIN c y ON y.m = s.m - fy.fm LEFT JOIN c z ON z.m = s.m - fx.fm - fy.fm WHERE s.size = 3 GROUP BY 1""")
def bounds_submodular(spark: SparkSession, d: str) -> DataFrame:
    ds = X.words(spark, d)
    known = settled(info.multi_information(ds, info.all_sets(ds, [2])).select("members", "c"), "c")
    return bounds.submodular(info.all_sets(ds, [3]), known).select("mask", r6("lb_sub").alias("lb"))


_TOKENS = "SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[a-z][a-z]+')) AS token FROM documents"


@query(f"""WITH t AS ({_TOKENS}), n AS (SELECT token, count(*)::BIGINT AS ones FROM t GROUP BY 1), k AS (SELECT count(*)::DOUBLE AS k FROM documents), h AS (SELECT token, ones, CASE WHEN ones >= k THEN 0 ELSE -(ones / k * log2(ones / k) + (k - ones) / k * log2((k - ones) / k)) END AS h FROM n CROSS JOIN k)
 SELECT token, ones, round(h, 6) + 0.0 AS h FROM h WHERE h >= 0.6 - 1e-9""")
def feature_prefilter(spark: SparkSession, d: str) -> DataFrame:
    docs = S.table(spark, d, "documents").select("doc_id", "text")
    n = docs.count()
    one = docs.select("doc_id", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-z][a-z]+)"), F.lit(1)))).alias("token"))
    counts = one.groupBy("token").agg(F.count(F.lit(1)).alias("ones"))
    h = V.binary_entropy(F.col("ones") / F.lit(float(n)))
    return counts.withColumn("h", h).where(F.col("h") >= 0.6 - V.EPS).select("token", "ones", r6("h").alias("h"))


# ---- engines


@query(O.irreducible(O.LINES, M, ALPHA, BETA, 5))
def irreducible_levelwise(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_levelwise(X.lines(spark, d), ALPHA, BETA, 5).sets)


@query(O.irreducible(O.LADDER, 12, ALPHA, BETA, 4))
def irreducible_levelwise_bounded(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_levelwise(X.ladder(spark, d), ALPHA, BETA, 4, bounds=("pair", "add", "replace"), hamming="paper").sets)


@query(O.irreducible(O.LINES, M, ALPHA, BETA, 5))
def irreducible_depth_first(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_depth_first(X.lines(spark, d), ALPHA, BETA, 5).sets)


_CUBED = [*X.LINE_BITS[:8], X.LINE_BITS[10]]


@query(O.irreducible(O.codes_of("lineitem", _CUBED), 9, ALPHA, BETA, 9))
def irreducible_exhaustive_cube(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_cube(X.lines(spark, d, [n for n, _ in _CUBED]), ALPHA, BETA, 9))


@query(O.irreducible(O.LINES, M, ALPHA, BETA, 4))
def irreducible_exhaustive(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_exhaustive(X.lines(spark, d), ALPHA, BETA, 4))


@query(O.irreducible(O.WORDS, WORD_M, 0.4, 0.7, 4))
def irreducible_words(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_levelwise(X.words(spark, d), 0.4, 0.7, 4).sets)


@query(O.irreducible(O.CLASSED, 11, ALPHA, BETA, 4, [*(1 << i for i in range(10)), 3 << 10], "AND (c.m & 3072) <> 0"))
def irreducible_targeted(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_targeted(X.classed_lines(spark, d), 10, ALPHA, BETA, 4))


_REGION_CODES = "SELECT vec_id, [" + ", ".join(f"CASE WHEN embedding[{x}] > 0 THEN 1 ELSE 0 END" for x in range(1, 65)) + "] AS v, CASE WHEN vec_id % 25 = 0 THEN 4 ELSE 2 * CAST(((embedding[3] > 0) <> (embedding[40] > 0)) AS INT) + label % 2 END AS t FROM embeddings"
_H = "(log2(sum(n)) - sum(n * log2(n)) / sum(n))"
_REGION_SQL = f"""WITH rows_ AS ({_REGION_CODES}), l AS (SELECT unnest(range(32)) AS a), r AS (SELECT unnest(range(32, 64)) AS b),
 ht AS (SELECT {_H} AS h FROM (SELECT count(*) AS n FROM rows_ GROUP BY t)),
 one AS (SELECT f, {_H} AS h FROM (SELECT f, count(*) AS n FROM rows_, (SELECT unnest(range(64)) AS f) GROUP BY f, v[f + 1]) GROUP BY f),
 onet AS (SELECT f, {_H} AS h FROM (SELECT f, count(*) AS n FROM rows_, (SELECT unnest(range(64)) AS f) GROUP BY f, v[f + 1], t) GROUP BY f),
 two AS (SELECT a, b, {_H} AS h FROM (SELECT a, b, count(*) AS n FROM rows_, l, r GROUP BY a, b, v[a + 1], v[b + 1]) GROUP BY a, b),
 three AS (SELECT a, b, {_H} AS h FROM (SELECT a, b, count(*) AS n FROM rows_, l, r GROUP BY a, b, v[a + 1], v[b + 1], t) GROUP BY a, b),
 z AS (SELECT a, b, oa.h + ob.h + ht.h - three.h AS c, greatest(oa.h + ob.h - two.h, oa.h + ht.h - ta.h, ob.h + ht.h - tb.h) AS most FROM three JOIN two USING (a, b) JOIN one oa ON oa.f = a JOIN one ob ON ob.f = b JOIN onet ta ON ta.f = a JOIN onet tb ON tb.f = b CROSS JOIN ht)"""


@query(f"{_REGION_SQL} SELECT (a + 1)::INT AS dim_a, (b + 1)::INT AS dim_b, round(c, 6) + 0.0 AS c FROM z WHERE c >= 0.8 - 1e-9 AND most <= 0.2 + 1e-9")
def irreducible_cross_regions(spark: SparkSession, d: str) -> DataFrame:
    ds = X.regions(spark, d)
    out = search.mine_cross_regions(ds, "A", "B", len(ds.features) - 1, ALPHA, BETA)
    dims = F.array(*[F.lit(int(f.position or 0)) for f in ds.features])
    return out.select(F.get(dims, F.get("members", F.lit(0))).alias("dim_a"), F.get(dims, F.get("members", F.lit(1))).alias("dim_b"), r6("c").alias("c"))


@query(f"SELECT * FROM ({O.irreducible(O.WORDS, WORD_M, 0.4, 0.7, 4)}) ORDER BY c DESC, mask LIMIT 5")
def irreducible_top5(spark: SparkSession, d: str) -> DataFrame:
    sets = found(search.mine_levelwise(X.words(spark, d), 0.4, 0.7, 4).sets)
    return search.top_k(sets, 5)


@query(O.irreducible(O.LABELLED, WORD_M + 1, 0.45, 0.5, 3, None, f"AND (c.m & {1 << WORD_M}) <> 0"))
def label_targeted_words(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_targeted(X.labelled_words(spark, d), WORD_M, 0.45, 0.5, 3))


@query(f"""WITH found AS ({O.irreducible(O.WORDS, WORD_M, 0.4, 0.7, 4)}) SELECT a.mask, count(b.mask)::BIGINT AS contained FROM found a LEFT JOIN found b ON b.mask <> a.mask AND (a.mask & b.mask) = b.mask GROUP BY 1""")
def antichain_violations(spark: SparkSession, d: str) -> DataFrame:
    """How many found sets each found set contains: none."""
    sets = search.mine_levelwise(X.words(spark, d), 0.4, 0.7, 4).sets
    inside = lattice.contained_pairs(sets).groupBy(F.col("outer_mask").alias("mask")).agg(F.count(F.lit(1)).alias("n"))
    return sets.select("mask").join(inside, "mask", "left").select("mask", F.coalesce("n", F.lit(0)).cast("long").alias("contained"))


@query(f"""WITH found AS ({O.irreducible(O.WORDS, WORD_M, 0.4, 0.7, 4)}), b AS (SELECT unnest(range({WORD_M})) AS i),
 around AS (SELECT mask, CASE WHEN (mask >> i) & 1 = 1 THEN 'subset' ELSE 'superset' END AS side, xor(mask, 1::BIGINT << i) AS other FROM found, b)
 SELECT mask, side, count(*)::BIGINT AS n FROM around WHERE other NOT IN (SELECT mask FROM found) GROUP BY 1, 2""")
def closure_counterexamples(spark: SparkSession, d: str) -> DataFrame:
    ds = X.words(spark, d)
    return lattice.closure_counterexamples(ds, settled(search.mine_levelwise(ds, 0.4, 0.7, 4).sets, "found"))


@query(f"{O.lattice(O.WORDS, WORD_M, 3)}, bad AS (SELECT DISTINCT a.s FROM c a JOIN c b ON b.s <> a.s AND (b.s & a.s) = b.s AND b.c > 0.4 + 1e-9) SELECT m AS mask, (size > 1 AND c >= 0.7 - 1e-9 AND s NOT IN (SELECT s FROM bad)) AS irreducible FROM c WHERE size = 3")
def irreducibility_tests(spark: SparkSession, d: str) -> DataFrame:
    ds = X.words(spark, d)
    sets = info.all_sets(ds, [3])
    full, reduced = (lattice.is_irreducible(ds, sets, 0.4, 0.7, m).select("mask", "irreducible") for m in ("all", "maximal"))
    return full.intersect(reduced)


@query(f"""{O.lattice(O.LADDER, 12, 4)} {O.subsets(ALPHA)} SELECT engine, c.m AS mask, size, round(c, 6) + 0.0 AS c, round(CASE WHEN size = 2 THEN 0 ELSE most END, 6) + 0.0 AS max_sub_c
 FROM c JOIN worst USING (s) CROSS JOIN (VALUES ('levelwise'), ('bounded'), ('depth_first'), ('lexicographic'), ('exhaustive')) e(engine) WHERE size > 1 AND c >= 0.25 - 1e-9 AND most <= {ALPHA} + 1e-9""")
def engine_difference(spark: SparkSession, d: str) -> DataFrame:
    """What each engine finds where bounds and conflicts act, with the largest score of a subset."""
    ds, low = X.ladder(spark, d), 0.25
    every = ("pair", "add", "replace")
    got = {
        "levelwise": search.mine_levelwise(ds, ALPHA, low, 4).sets, "bounded": search.mine_levelwise(ds, ALPHA, low, 4, bounds=every, hamming="tight").sets,
        "depth_first": search.mine_depth_first(ds, ALPHA, low, 4, every).sets, "lexicographic": search.mine_depth_first(ds, ALPHA, low, 4, (), False, order="lexicographic").sets,
        "exhaustive": search.mine_exhaustive(ds, ALPHA, low, 4),
    }
    out = None
    for name, sets in got.items():
        each = sets.select(F.lit(name).alias("engine"), "mask", "size", r6("c").alias("c"), r6("max_sub_c").alias("max_sub_c"))
        out = each if out is None else out.unionByName(each)
    return out


@query(f"SELECT size, count(*)::BIGINT AS n FROM ({O.irreducible(O.WORDS, WORD_M, 0.4, 0.7, 4)}) GROUP BY 1")
def result_size_histogram(spark: SparkSession, d: str) -> DataFrame:
    return search.mine_levelwise(X.words(spark, d), 0.4, 0.7, 4).sets.groupBy("size").agg(F.count(F.lit(1)).alias("n"))


TOGGLES = {"none": ((), False), "pair": (("pair",), False), "distance": (("add", "replace"), False), "all": (("pair", "add", "replace"), False), "all_conflict": (("pair", "add", "replace"), True)}


@query()
def ablation_counts(spark: SparkSession, d: str) -> DataFrame:
    ds, out = X.ladder(spark, d), None
    for name, (kinds, conflict) in TOGGLES.items():
        m = search.mine_depth_first(ds, ALPHA, BETA, 4, kinds, conflict, hamming="paper")
        p = m.profile.withColumn("toggle", F.lit(name))
        out = p if out is None else out.unionByName(p)
    return out.select("toggle", "level", "rule", "n")


@query(f"""{O.lattice(O.LADDER, 12, 4)} SELECT (size + 1)::INT AS level, sum(11 - floor(log2(s)))::BIGINT AS nodes FROM c WHERE size < 4 AND c <= {ALPHA} + 1e-9 GROUP BY 1""")
def unbounded_nodes(spark: SparkSession, d: str) -> DataFrame:
    """Nodes that the search visits by level without any bound or conflict cut: the children of weak sets."""
    m = search.mine_depth_first(X.ladder(spark, d), ALPHA, BETA, 4, (), False)
    return m.profile.where("rule = 'nodes'").select("level", F.col("n").alias("nodes"))


#: The small-sample shape: 33 rows of linked markers; the number of features grows to 90.
_ROWS, _FLIP, _SEED, _FEATURES = 33, 0.3, 7, (20, 40, 60, 90)


def _markers(spark: SparkSession, features: int, rows: int = _ROWS) -> Dataset:
    return synth.marker_chain(spark, rows, features, _FLIP, _SEED)


def _nodes_sql() -> str:
    every = "SELECT x.f AS a, y.f AS b, z.f AS c FROM range(90) x(f), range(90) y(f), range(90) z(f) WHERE x.f < y.f AND y.f < z.f"
    grid = ", ".join(f"({m})" for m in _FEATURES)
    return f"""{O.wide(90, every, O.chain(_ROWS, 90, _FLIP, _SEED))}, g(m) AS (VALUES {grid})
 SELECT m::INT AS features, 2 AS level, (m * (m - 1) // 2)::BIGINT AS nodes FROM g UNION ALL SELECT m::INT, 3, sum(m - 1 - j)::BIGINT FROM g, two WHERE j < m AND c <= {ALPHA} + 1e-9 GROUP BY m
 UNION ALL SELECT m::INT, 4, sum(m - 1 - c)::BIGINT FROM g, three JOIN two ab ON ab.i = a AND ab.j = b WHERE three.c < m AND ab.c <= {ALPHA} + 1e-9 AND ci <= {ALPHA} + 1e-9 GROUP BY m""".replace("sum(m - 1 - c)", "sum(m - 1 - three.c)")


@query(_nodes_sql())
def efficiency_nodes(spark: SparkSession, d: str) -> DataFrame:
    """Nodes by the number of features and level, without bounds, for sets of up to four markers."""
    out = None
    for m in _FEATURES:
        got = search.mine_depth_first(_markers(spark, m), ALPHA, BETA, 4, (), False).profile.where("rule = 'nodes'").select(F.lit(m).alias("features"), "level", F.col("n").alias("nodes"))
        out = got if out is None else out.unionByName(got)
    return out


def efficiency_grid(features: tuple[int, ...] = (20, 30, 40), middle: int = 40) -> list[tuple]:
    """(what varies, its value, features, rows, copies of each row, alpha, beta, bounds, conflict cut)."""
    every = ("pair", "add", "replace")
    out: list[tuple] = [("features", float(m), m, _ROWS, 1, ALPHA, BETA, every, True) for m in features]
    out += [("copies", float(r), middle, _ROWS, r, ALPHA, BETA, every, True) for r in (1, 4, 16)]
    out += [("rows", float(r), middle, r, 1, ALPHA, BETA, every, True) for r in (33, 66, 132)]
    out += [("alpha", a, middle, _ROWS, 1, a, BETA, every, True) for a in (0.1, 0.2, 0.3)]
    out += [("beta", b, middle, _ROWS, 1, ALPHA, b, every, True) for b in (0.5, 0.7, 0.9)]
    return out + [(f"toggle {name}", 0.0, middle, _ROWS, 1, ALPHA, BETA, kinds, cut) for name, (kinds, cut) in TOGGLES.items()]


def efficiency_data(spark: SparkSession, features: int, rows: int, copies: int) -> Dataset:
    return _markers(spark, features, rows) if copies == 1 else synth.marker_chain(spark, rows, features, _FLIP, _SEED, copies)


@query()
def efficiency_profile(spark: SparkSession, d: str) -> DataFrame:
    """Nodes, counted sets and found sets of up to four markers over the grid of the efficiency study."""
    out = None
    for what, value, m, rows, copies, alpha, beta, kinds, conflict in efficiency_grid():
        r = search.mine_depth_first(efficiency_data(spark, m, rows, copies), alpha, beta, 4, kinds, conflict, hamming="paper")
        sums = [F.coalesce(F.sum(F.when(F.col("rule") == rule, F.col("n"))), F.lit(0)).alias(name) for rule, name in (("nodes", "nodes"), ("counted", "counted"), ("conflict cut", "conflict_cut"))]
        got = r.profile.agg(*sums).join(F.broadcast(r.sets.agg(F.count(F.lit(1)).alias("found"))), F.lit(True)).select(F.lit(what).alias("varies"), F.lit(value).alias("value"), "*")
        out = got if out is None else out.unionByName(got)
    return out


@query(f"{O.lattice(O.LINES, M, 5)}, weak AS (SELECT * FROM c WHERE c <= 0.2 + 1e-9) SELECT (size + 0)::INT AS level, count(*)::BIGINT AS n FROM weak w WHERE size > 1 AND NOT EXISTS (SELECT 1 FROM c b WHERE b.size < w.size AND b.size > 1 AND (b.s & w.s) = b.s AND b.c > 0.2 + 1e-9) GROUP BY 1")
def search_profile(spark: SparkSession, d: str) -> DataFrame:
    return search.mine_levelwise(X.lines(spark, d), ALPHA, BETA, 5).profile.where("rule = 'weak' and n > 0").select("level", "n")


@query(f"""{O.lattice(O.EXAMPLE, 11, 4)} {O.subsets(0.25)} SELECT c.m AS mask, size, round(c, 6) + 0.0 AS c FROM c JOIN worst USING (s) WHERE size > 1 AND c >= 0.6 - 1e-9 AND most <= 0.25 + 1e-9""")
def running_example(spark: SparkSession, d: str) -> DataFrame:
    return found(search.mine_levelwise(X.example(spark), 0.25, 0.6, 4, bounds=("pair", "add", "replace"), hamming="paper").sets)


@query(f"{O.lattice(O.LINES, M, 3)} SELECT size, round(max(c), 6) + 0.0 AS c FROM c WHERE size IN (2, 3) AND (m & 1033) = m GROUP BY 1")
def xor_motivation(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return info.multi_information(ds, info.all_sets(ds, [2, 3], P3)).groupBy("size").agg(F.max("c").alias("c")).select("size", r6("c").alias("c"))


# ---- tuning


@query(f"{O.lattice(O.WORDS, WORD_M, 3)} SELECT m AS mask, round(c, 6) + 0.0 AS c, round(cume_dist() OVER (ORDER BY round(c, 9)), 6) + 0.0 AS cdf FROM c WHERE size = 3")
def triple_cdf(spark: SparkSession, d: str) -> DataFrame:
    return tuning.c_cdf(X.words(spark, d)).select("mask", r6("c").alias("c"), r6("cdf").alias("cdf"))


@query(f"{O.lattice(O.WORDS, WORD_M, 3)} {O.subsets(0)}, g AS (SELECT c.m, c - most AS gap FROM c JOIN worst USING (s) WHERE size = 3) SELECT m AS mask, round(gap, 6) + 0.0 AS gap, round(cume_dist() OVER (ORDER BY round(gap, 9)), 6) + 0.0 AS cdf FROM g")
def gap_cdf(spark: SparkSession, d: str) -> DataFrame:
    return tuning.gap_cdf(X.words(spark, d)).select("mask", r6("gap").alias("gap"), r6("cdf").alias("cdf"))


@query(f"{O.lattice(O.WORDS, WORD_M, 3)} {O.subsets(0)}, g AS (SELECT c, c - most AS gap FROM c JOIN worst USING (s) WHERE size = 3), q AS (SELECT quantile_cont(c, 0.6) AS beta, quantile_cont(gap, 0.6) AS width FROM g) SELECT round(beta - width, 6) + 0.0 AS alpha, round(beta, 6) + 0.0 AS beta, (beta - width > 0 AND width > 0) AS valid FROM q")
def suggested_thresholds(spark: SparkSession, d: str) -> DataFrame:
    return tuning.suggest_thresholds(X.words(spark, d), 0.4).select(r6("alpha").alias("alpha"), r6("beta").alias("beta"), "valid")


# ---- baselines

_ITEMS = f"""{O.lattice(O.LINES, M, 5)}, ones AS (SELECT f, fm, sum(CASE WHEN code & fm <> 0 THEN w ELSE 0 END) AS n FROM codes CROSS JOIN feats GROUP BY 1, 2),
 it AS (SELECT m, max(size) AS size, sum(CASE WHEN cell = m THEN n ELSE 0 END)::BIGINT AS support, sum(CASE WHEN cell <> 0 THEN n ELSE 0 END)::BIGINT AS any_n FROM cells JOIN sets USING (m) GROUP BY 1),
 me AS (SELECT it.m, max(size) AS size, max(support) AS support, max(support)::DOUBLE / max(ones.n) AS all_confidence, max(support)::DOUBLE / max(any_n) AS coherence FROM it JOIN ones ON it.m & fm <> 0 GROUP BY 1)"""


@query(f"{_ITEMS} SELECT m AS mask, support, round(all_confidence, 6) + 0.0 AS all_confidence FROM me WHERE size = 5")
def all_confidence(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return baselines.itemset_measures(ds, info.all_sets(ds, [5])).select("mask", "support", r6("all_confidence").alias("all_confidence"))


@query(f"{_ITEMS} SELECT m AS mask, round(coherence, 6) + 0.0 AS coherence FROM me WHERE size = 5")
def coherence(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return baselines.itemset_measures(ds, info.all_sets(ds, [5])).select("mask", r6("coherence").alias("coherence"))


@query(f"{_ITEMS} SELECT m AS mask, size, round(all_confidence, 6) + 0.0 AS all_confidence FROM me WHERE size BETWEEN 2 AND 4 AND all_confidence >= 0.2 - 1e-9")
def correlated_patterns(spark: SparkSession, d: str) -> DataFrame:
    return baselines.mine_patterns(X.lines(spark, d), "all_confidence", 0.2, 4).select("mask", "size", r6("all_confidence").alias("all_confidence"))


@query(f"{_ITEMS} SELECT m AS mask, size, round(coherence, 6) + 0.0 AS coherence FROM me WHERE size BETWEEN 2 AND 4 AND coherence >= 0.1 - 1e-9")
def coherent_patterns(spark: SparkSession, d: str) -> DataFrame:
    return baselines.mine_patterns(X.lines(spark, d), "coherence", 0.1, 4).select("mask", "size", r6("coherence").alias("coherence"))


@query(f"{_ITEMS}, t AS (SELECT * FROM me WHERE size = 5) SELECT (SELECT count(*) FROM t a, t b WHERE b.m = 4932 AND round(a.all_confidence, 9) < round(b.all_confidence, 9))::BIGINT AS below_all_confidence, (SELECT count(*) FROM t a, t b WHERE b.m = 4932 AND round(a.coherence, 9) < round(b.coherence, 9))::BIGINT AS below_coherence")
def pattern_tail_position(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    at = [baselines.measure_distribution(ds, 5, m).where(F.col("mask") == X.PLANTED[2]).select(F.col("below").cast("long").alias(f"below_{m}")) for m in ("all_confidence", "coherence")]
    return at[0].join(F.broadcast(at[1]), F.lit(True))


@query(f"{_ITEMS} SELECT least(greatest(floor(all_confidence * 20) + 1, 0), 21)::INT AS bucket, count(*)::BIGINT AS n FROM me WHERE size = 5 GROUP BY 1")
def measure_histogram(spark: SparkSession, d: str) -> DataFrame:
    return baselines.histogram(baselines.measure_distribution(X.lines(spark, d), 5, "all_confidence"), "all_confidence", 0.0, 1.0, 20)


def _mrmr_sql(form: str, codes: str = O.WORDS, m: int = WORD_M, target: int = WORD_M - 1, picks: int = 3) -> str:
    pick = lambda k: (f"rel.mi - (SELECT avg(mi) FROM mi x WHERE x.i = rel.j AND x.j IN (SELECT f FROM picked{k - 1}))" if form == "difference" else f"rel.mi / ((SELECT avg(mi) FROM mi x WHERE x.i = rel.j AND x.j IN (SELECT f FROM picked{k - 1})) + 0.001)")
    sql = f"""{O.lattice(codes, m, 2)} {O.PAIRS}, mi AS (SELECT i, j, mi FROM pairs UNION ALL SELECT j, i, mi FROM pairs), rel AS (SELECT j, mi FROM mi WHERE i = {target}),
 picked1 AS (SELECT 1 AS step, j AS f, mi AS score FROM rel ORDER BY round(mi, 12) DESC, j LIMIT 1)"""
    for k in range(2, picks + 1):
        sql += f", picked{k} AS (SELECT * FROM picked{k - 1} UNION ALL (SELECT {k}, j, score FROM (SELECT j, {pick(k)} AS score FROM rel WHERE j NOT IN (SELECT f FROM picked{k - 1})) ORDER BY round(score, 12) DESC, j LIMIT 1))"
    return sql + f" SELECT step::INT AS step, f::INT AS feature, round(score, 6) + 0.0 AS score FROM picked{picks}"


def _agreement_sql(truth: list[int], form: str) -> str:
    own = f"SELECT feature FROM ({_mrmr_sql(form, O.LINES, M, truth[-1], len(truth) - 1)})"
    both = ", ".join(map(str, truth[:-1]))
    return f"SELECT {truth[-1]} AS target, '{form}' AS form, hit / ({2 * (len(truth) - 1)} - hit)::DOUBLE AS jaccard FROM (SELECT count(*) FILTER (feature IN ({both})) AS hit FROM ({own}))"


def _mrmr(spark: SparkSession, d: str, form: str) -> DataFrame:
    return baselines.mrmr(X.words(spark, d), WORD_M - 1, 3, form).select("step", "feature", r6("score").alias("score"))


@query(_mrmr_sql("difference"))
def mrmr_difference(spark: SparkSession, d: str) -> DataFrame:
    return _mrmr(spark, d, "difference")


@query(_mrmr_sql("quotient"))
def mrmr_quotient(spark: SparkSession, d: str) -> DataFrame:
    return _mrmr(spark, d, "quotient")


@query(" UNION ALL ".join(_agreement_sql(t, f) for t in (P3, P4, P5) for f in ("difference", "quotient")))
def mrmr_misses_parities(spark: SparkSession, d: str) -> DataFrame:
    """For each planted parity: how much of it the greedy picks for its last member have."""
    ds, out = X.lines(spark, d), None
    p = settled(pairs.pair_stats(ds), "pairs")
    for truth in (P3, P4, P5):
        for form in ("difference", "quotient"):
            got = baselines.agreement(baselines.mrmr(ds, truth[-1], len(truth) - 1, form, p), truth[:-1]).select(F.lit(truth[-1]).alias("target"), F.lit(form).alias("form"), "jaccard")
            out = got if out is None else out.unionByName(got)
    return out


@query(f"{O.lattice(O.WORDS, WORD_M, 2)} {O.PAIRS} SELECT i::INT AS i, j::INT AS j, round(mi, 6) + 0.0 AS mi FROM pairs WHERE mi >= 0.4 - 1e-9")
def strong_pairs(spark: SparkSession, d: str) -> DataFrame:
    return pairs.strong_pairs(pairs.pair_stats(X.words(spark, d)), 0.4).select("i", "j", r6("mi").alias("mi"))


_WIDE_WORDS = "(SELECT " + ", ".join(f"CAST({e} AS INT) AS b{i}" for i, (_, e) in enumerate(X.word_bits("regexp_matches"))) + " FROM documents)"


def _corr_sql(kind: str) -> str:
    value = (lambda c: c) if kind == "pearson" else (lambda c: f"count(*) * pow({c}, 2)")
    return " UNION ALL ".join(f"SELECT {i}::INT AS i, {j}::INT AS j, round({value(f'corr(b{i}, b{j})')}, 6) + 0.0 AS value FROM {_WIDE_WORDS}" for i, j in combinations(range(WORD_M), 2))


def _measure(spark: SparkSession, d: str, kind: str) -> DataFrame:
    ds = X.words(spark, d)
    return pairs.pair_measure(pairs.pair_stats(ds), ds.rows, kind).select("i", "j", r6("value").alias("value"))


@query(_corr_sql("pearson"))
def pair_pearson(spark: SparkSession, d: str) -> DataFrame:
    return _measure(spark, d, "pearson")


@query(_corr_sql("chi2"))
def pair_chi2(spark: SparkSession, d: str) -> DataFrame:
    return _measure(spark, d, "chi2")


# ---- significance


def _planted(ds: Dataset) -> DataFrame:
    return info.sets_frame(ds, [P3, P4, P5])


_CELLS = """, pick AS (SELECT * FROM sets WHERE m IN (1033, 2210, 4932)), every AS (SELECT p.m, p.size, bit_or(CASE WHEN (r.i >> b.k) & 1 = 1 THEN b.fm ELSE 0 END)::BIGINT AS cell
 FROM pick p, range(32) r(i), LATERAL (SELECT fm, row_number() OVER (ORDER BY fm) - 1 AS k FROM feats WHERE p.m & fm <> 0) b WHERE r.i < (1 << p.size) GROUP BY p.m, p.size, r.i),
 pmf AS (SELECT e.m, e.size, e.cell, coalesce(x.n, 0)::BIGINT AS n, coalesce(x.n, 0) / k AS p FROM every e LEFT JOIN cells x ON x.m = e.m AND x.cell = e.cell CROSS JOIN k)"""


@query(f"{O.lattice(O.LINES, M, 5)} {_CELLS} SELECT m AS mask, cell, n, round(p, 6) + 0.0 AS p FROM pmf")
def joint_pmf(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return significance.joint_pmf(ds, _planted(ds)).select("mask", "cell", "n", r6("p").alias("p"))


@query(f"""{O.lattice(O.LINES, M, 5)} {_CELLS}, parts AS (SELECT e.m, e.cell, s.m AS pm, CASE WHEN s.size = 2 THEN 1 ELSE 2 - e.size END AS power FROM every e JOIN sets s ON s.size <= 2 AND (s.m & e.m) = s.m),
 q AS (SELECT p.m, p.cell, exp(sum(power * ln(x.n / k))) AS q FROM parts p JOIN cells x ON x.m = p.pm AND x.cell = p.cell & p.pm CROSS JOIN k GROUP BY 1, 2), t AS (SELECT m, sum(q) AS t FROM q GROUP BY 1)
 SELECT pmf.m AS mask, round(sum(CASE WHEN p > 0 THEN p * log2(p / (q / t)) ELSE 0 END), 6) + 0.0 AS kl FROM pmf JOIN q USING (m, cell) JOIN t USING (m) GROUP BY 1""")
def superposition_kl(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return significance.interaction_strength(ds, _planted(ds)).select("mask", r6("kl").alias("kl"))


@query()
def bootstrap_p_values(spark: SparkSession, d: str) -> DataFrame:
    ds, ex = X.lines(spark, d), X.example(spark)
    a = significance.p_values(ds, _planted(ds)).withColumn("data", F.lit("lines"))
    b = significance.p_values(ex, info.sets_frame(ex, [[0, 1, 2], [6, 7, 8, 9]])).withColumn("data", F.lit("example"))
    return a.unionByName(b).select("data", "mask", r6("kl").alias("kl"), "p_value")


@query()
def p_value_histogram(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d)
    return significance.p_value_histogram(significance.p_values(ds, info.all_sets(ds, [3])))


_LOCI = "(VALUES ('locus_1', 1.0, 5.0), ('locus_2', 50.0, 60.0)) l(name, lo, hi)"


@query(f"{_REGION_SQL}, f AS (SELECT (a + 1)::DOUBLE AS pa, (b + 1)::DOUBLE AS pb FROM z WHERE c >= 0.8 - 1e-9 AND most <= 0.2 + 1e-9) SELECT pa AS position_a, pb AS position_b, name AS locus FROM f LEFT JOIN {_LOCI} ON pa BETWEEN lo AND hi OR pb BETWEEN lo AND hi")
def pair_positions(spark: SparkSession, d: str) -> DataFrame:
    ds = X.regions(spark, d)
    t = len(ds.features) - 1
    loci = spark.createDataFrame([("locus_1", 1.0, 5.0), ("locus_2", 50.0, 60.0)], "name string, lo double, hi double")
    sets = search.mine_cross_regions(ds, "A", "B", t, ALPHA, BETA)
    return significance.pair_positions(sets, ds.catalogue(), t, loci).select("position_a", "position_b", "locus")


# ---- classification


@query(f"WITH codes AS ({O.CLASSED}) SELECT (dense_rank() OVER (ORDER BY cell) - 1)::INT AS level, n FROM (SELECT code & 9 AS cell, sum(w)::BIGINT AS n FROM codes GROUP BY 1)")
def combined_feature_levels(spark: SparkSession, d: str) -> DataFrame:
    return classify.combined_levels(X.classed_lines(spark, d), [0, 3])


@query()
def cart_accuracy(spark: SparkSession, d: str) -> DataFrame:
    """Ten-fold accuracy with all features, the found sets' members singly, and these sets combined."""
    ds = X.classed_lines(spark, d)
    rows = X.classed_rows(spark, d, ds)
    sets = [r["members"] for r in search.top_k(search.mine_targeted(ds, 10, ALPHA, BETA, 3), 5).collect()]  # five rows
    out = None
    for kind in ("all", "members", "combined") if sets else ("all",):
        df = classify.design_matrix(rows, ds, kind, sets, 10)
        got = classify.cv_accuracy(df, ["l_orderkey", "l_linenumber"], max_depth=2).select(F.lit(kind).alias("kind"), "accuracy", "majority_share")
        out = got if out is None else out.unionByName(got)
    return out


@query(f"WITH codes AS ({O.CLASSED}) SELECT round(max(n) / sum(n), 6) + 0.0 AS majority_share FROM (SELECT code >> 10 AS label, sum(w)::DOUBLE AS n FROM codes GROUP BY 1)")
def majority_share(spark: SparkSession, d: str) -> DataFrame:
    ds = X.classed_lines(spark, d)
    return classify.majority_share(ds.codes.select(ds.value(10).alias("label"), "w"), "label").select(r6("majority_share").alias("majority_share"))


def _recovery_sql(noise: float, beta: float) -> str:
    truth = ", ".join(map(str, synth.embedded_masks()))
    found_ = O.irreducible(O.embedded(noise, 1), 15, ALPHA, beta, 5)
    return f"SELECT {noise}::DOUBLE AS noise, {beta}::DOUBLE AS beta, hit::BIGINT AS true_pos, (n - hit)::BIGINT AS false_pos, ({len(synth.embedded_masks())} - hit)::BIGINT AS missed FROM (SELECT count(*) AS n, count(*) FILTER (mask IN ({truth})) AS hit FROM ({found_}))"


_NOISE = ((0.02, 0.5), (0.005, 0.8), (0.02, 0.8))


@query(" UNION ALL ".join(_recovery_sql(n, b) for n, b in _NOISE))
def embedded_recovery(spark: SparkSession, d: str) -> DataFrame:
    """Embedded parities that are found, and what else, by noise and threshold."""
    out = None
    for noise, beta in _NOISE:
        ds = synth.embedded_patterns(spark, noise=noise, seed=1)
        got = baselines.recovery(search.mine_depth_first(ds, ALPHA, beta, 5, ("pair",)).sets, synth.embedded_masks())
        got = got.select(F.lit(noise).alias("noise"), F.lit(beta).alias("beta"), "true_pos", "false_pos", "missed")
        out = got if out is None else out.unionByName(got)
    return out


# ---- surrounding operators

_MASKS = (3, 5, 7, 24)


@query(f"""WITH p AS (SELECT time_bucket(INTERVAL '1 day', ts) AS w, user_id, bit_or(CASE event_type {" ".join(f"WHEN '{k}' THEN {1 << i}" for i, k in enumerate(X.KINDS))} ELSE 0 END)::BIGINT AS code FROM events GROUP BY 1, 2),
 cc AS (SELECT w, code, count(*) AS n FROM p GROUP BY 1, 2), s(mask) AS (VALUES {", ".join(f"({m})" for m in _MASKS)}), parts AS (SELECT mask, mask AS part, -1 AS sign FROM s UNION ALL SELECT mask, 1 << i, 1 FROM s, range(5) r(i) WHERE (mask >> i) & 1 = 1),
 cells AS (SELECT w, mask, part, max(sign) AS sign, code & part AS cell, sum(n) AS n FROM cc, parts GROUP BY 1, 2, 3, 5), h AS (SELECT w, mask, part, max(sign) AS sign, sum(n) AS k, log2(sum(n)) - sum(n * log2(n)) / sum(n) AS h FROM cells GROUP BY 1, 2, 3)
 SELECT w::VARCHAR[:10] AS day, mask::BIGINT AS mask, max(k)::BIGINT AS rows, round(greatest(sum(sign * h), 0), 6) + 0.0 AS c FROM h GROUP BY w, mask""".replace("w::VARCHAR[:10]", "strftime(w, '%Y-%m-%d')"))
def window_pair_mi(spark: SparkSession, d: str) -> DataFrame:
    out = windows.window_multi_information(S.table(spark, d, "events"), X.KINDS, _MASKS, "1 day")
    return out.select(F.date_format("w_start", "yyyy-MM-dd").alias("day"), "mask", "rows", r6("c").alias("c"))


@query(f"""WITH e AS (SELECT *, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gap FROM events), s AS (SELECT *, sum(CASE WHEN gap IS NULL OR gap >= INTERVAL '6 hours' THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM e)
 SELECT user_id AS "user", bit_or(CASE event_type {" ".join(f"WHEN '{k}' THEN {1 << i}" for i, k in enumerate(X.KINDS))} ELSE 0 END)::BIGINT AS code, count(*)::BIGINT AS events, strftime(min(ts), '%Y-%m-%d %H:%M') AS started FROM s GROUP BY user_id, sid""")
def session_presence(spark: SparkSession, d: str) -> DataFrame:
    out = windows.session_presence(S.table(spark, d, "events"), X.KINDS, "6 hours")
    return out.select("user", "code", "events", F.date_format("s_start", "yyyy-MM-dd HH:mm").alias("started"))


_STAR_MASKS = [*(1 << i for i in range(9)), 7 << 9]


@query(f"{O.lattice(O.STAR, 10, 1, _STAR_MASKS)} SELECT f::INT AS feature, round(c.h, 6) + 0.0 AS h FROM feats JOIN c ON c.m = fm")
def star_join_marginals(spark: SparkSession, d: str) -> DataFrame:
    return X.star(spark, d).catalogue().select("feature", r6("h").alias("h"))


@query(f"{O.lattice(O.STAR, 10, 2, _STAR_MASKS)} SELECT a.f::INT AS i, b.f::INT AS j, round(c.c, 6) + 0.0 AS mi FROM feats a JOIN feats b ON a.f < b.f JOIN c ON c.m = a.fm | b.fm")
def star_priority_pairs(spark: SparkSession, d: str) -> DataFrame:
    return pairs.field_pairs(X.star(spark, d)).select("i", "j", r6("mi").alias("mi"))


_FOUR = X.LINE_BITS[:4]
_FOUR_SQL = "(SELECT " + ", ".join(f"CAST({e} AS INT) AS {n}" for n, e in _FOUR) + " FROM lineitem)"


def _grouped(kind: str) -> str:
    sets = {"cube": "CUBE (qty, disc, tax, status)", "rollup": "ROLLUP (qty, disc, tax, status)", "sets": "GROUPING SETS ((qty, disc), (tax, status), ())"}[kind]
    return f"SELECT grouping(qty, disc, tax, status)::BIGINT AS g, qty, disc, tax, status, count(*)::BIGINT AS n FROM {_FOUR_SQL} GROUP BY {sets}"


def _four(spark: SparkSession, d: str) -> DataFrame:
    return X.lines(spark, d).wide().select(*[n for n, _ in _FOUR], "w")




@query(_grouped("cube"))
def op_cube_counts(spark: SparkSession, d: str) -> DataFrame:
    return _four(spark, d).cube("qty", "disc", "tax", "status").agg(F.grouping_id().alias("g"), F.sum("w").alias("n")).select("g", "qty", "disc", "tax", "status", "n")


@query(_grouped("rollup"))
def op_rollup(spark: SparkSession, d: str) -> DataFrame:
    return _four(spark, d).rollup("qty", "disc", "tax", "status").agg(F.grouping_id().alias("g"), F.sum("w").alias("n")).select("g", "qty", "disc", "tax", "status", "n")


@query(_grouped("sets"))
def op_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    df = _four(spark, d)
    got = df.groupingSets([["qty", "disc"], ["tax", "status"], []], "qty", "disc", "tax", "status").agg(F.grouping_id("qty", "disc", "tax", "status").alias("g"), F.sum("w").alias("n"))
    return got.select("g", "qty", "disc", "tax", "status", "n")


@query(O.DAYS.replace("SELECT user_id, date_trunc('day', ts) AS day", "SELECT user_id, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day").replace(", max(CASE WHEN value > 50 THEN 1 ELSE 0 END) AS big", ""))
def op_pivot_presence(spark: SparkSession, d: str) -> DataFrame:
    e = S.table(spark, d, "events").groupBy("user_id", F.date_format("ts", "yyyy-MM-dd").alias("day")).pivot("event_type", list(X.KINDS)).agg(F.lit(1))
    return e.fillna(0, list(X.KINDS))


@query(f"SELECT feature, value, sum(n)::BIGINT AS n FROM (SELECT *, 1 AS n FROM {_FOUR_SQL}) UNPIVOT (value FOR feature IN (qty, disc, tax, status)) GROUP BY 1, 2")
def op_unpivot_long(spark: SparkSession, d: str) -> DataFrame:
    long = _four(spark, d).unpivot(["w"], ["qty", "disc", "tax", "status"], "feature", "value")
    return long.groupBy("feature", "value").agg(F.sum("w").alias("n"))


_WORD_C = O.lattice(O.WORDS, WORD_M, 3)


def _word_sets(spark: SparkSession, d: str) -> DataFrame:
    ds = X.words(spark, d)
    return settled(info.multi_information(ds, info.all_sets(ds, [2, 3])).select("members", "size", "mask", "c"), "words")


@query(f"{_WORD_C} SELECT b.m AS mask, count(*)::BIGINT AS strong_pairs FROM c a JOIN c b ON a.size = 2 AND b.size = 3 AND (a.m & b.m) = a.m WHERE a.c >= 0.5 GROUP BY 1")
def op_contains_theta(spark: SparkSession, d: str) -> DataFrame:
    c = _word_sets(spark, d)
    a, b = c.where("size = 2 and c >= 0.5").select(F.col("mask").alias("a")), c.where("size = 3").select("mask")
    return b.join(F.broadcast(a), F.col("a").bitwiseAND(F.col("mask")) == F.col("a")).groupBy("mask").agg(F.count(F.lit(1)).alias("strong_pairs"))


@query(f"{_WORD_C} SELECT b.m AS mask FROM c b WHERE b.size = 3 AND (SELECT count(*) FROM c a WHERE a.size = 2 AND (a.m & b.m) = a.m AND a.c <= 0.4 + 1e-9) = 3")
def op_semi_weak(spark: SparkSession, d: str) -> DataFrame:
    c = _word_sets(spark, d)
    weak = c.where(F.col("size") == 2).where(F.col("c") <= 0.4 + V.EPS).select("members")
    return lattice.subset_prune(lattice.join_step(weak), weak).select(X.words(spark, d).mask(F.col("members")).alias("mask"))


@query(f"{_WORD_C} SELECT b.m AS mask FROM c b WHERE b.size = 3 AND NOT EXISTS (SELECT 1 FROM c a WHERE a.size = 2 AND (a.m & b.m) = a.m AND a.c > 0.4 + 1e-9)")
def op_anti_conflict(spark: SparkSession, d: str) -> DataFrame:
    c = _word_sets(spark, d)
    conflict = c.where(F.col("size") == 2).where(F.col("c") > 0.4 + V.EPS).select(F.col("members").alias("sub"))
    subs = c.where("size = 3").select("mask", F.explode(lattice.without_each(F.col("members"))).alias("sub"))
    return c.where("size = 3").select("mask").join(subs.join(conflict, "sub", "left_semi").select("mask").distinct(), "mask", "left_anti")


@query("SELECT e.event_id, " + ", ".join(f"epoch_us(e_{k}.ts)::BIGINT AS last_{k}" for k in X.KINDS) + " FROM events e " + " ".join(f"ASOF LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type = '{k}') e_{k} ON e.user_id = e_{k}.user_id AND e.ts > e_{k}.ts" for k in X.KINDS))
def op_asof_state(spark: SparkSession, d: str) -> DataFrame:
    out = windows.last_state(S.table(spark, d, "events"), X.KINDS)
    return out.select("event_id", *[F.unix_micros(F.col(f"last_{k}").cast("timestamp")).alias(f"last_{k}") for k in X.KINDS])


@query(f"SELECT l_quantity AS at, name AS locus, count(*)::BIGINT AS n FROM lineitem JOIN {_LOCI} ON l_quantity BETWEEN lo AND hi GROUP BY 1, 2")
def op_interval_loci(spark: SparkSession, d: str) -> DataFrame:
    """Lines by the locus that their quantity, as a position, falls in."""
    loci = spark.createDataFrame([("locus_1", 1.0, 5.0), ("locus_2", 50.0, 60.0)], "locus string, lo double, hi double")
    at = S.table(spark, d, "lineitem").select(F.col("l_quantity").alias("at"))
    return at.join(F.broadcast(loci), F.col("at").between(F.col("lo"), F.col("hi"))).groupBy("at", "locus").agg(F.count(F.lit(1)).alias("n"))


@query(f"""WITH a AS ({O.irreducible(O.WORDS, WORD_M, 0.4, 0.7, 3)}), b AS ({O.irreducible(O.WORDS, WORD_M, 0.4, 0.75, 3)}), x AS (SELECT mask FROM a), y AS (SELECT mask FROM b)
 SELECT 'union' AS op, mask FROM (SELECT * FROM x UNION SELECT * FROM y) UNION ALL SELECT 'intersect', mask FROM (SELECT * FROM x INTERSECT SELECT * FROM y) UNION ALL SELECT 'except', mask FROM (SELECT * FROM x EXCEPT SELECT * FROM y)""")
def op_setops(spark: SparkSession, d: str) -> DataFrame:
    ds = X.words(spark, d)
    a, b = (settled(search.mine_levelwise(ds, 0.4, beta, 3).sets.select("mask"), "found") for beta in (0.7, 0.75))
    tag = lambda df, op: df.select(F.lit(op).alias("op"), "mask")
    return tag(a.unionByName(b).distinct(), "union").unionByName(tag(a.intersect(b), "intersect")).unionByName(tag(a.exceptAll(b), "except"))


@query(f"{_WORD_C} SELECT m AS mask, row_number() OVER (ORDER BY round(c, 9) DESC, m)::INT AS n, round(percent_rank() OVER (ORDER BY round(c, 9)), 6) + 0.0 AS pr, round(round(c, 9) - lag(round(c, 9)) OVER (ORDER BY round(c, 9), m), 6) + 0.0 AS step FROM c WHERE size = 3")
def op_rank_windows(spark: SparkSession, d: str) -> DataFrame:
    c = _word_sets(spark, d).where("size = 3").withColumn("r", F.round("c", 9))
    up = Window.orderBy("r", "mask")
    return c.select("mask", F.row_number().over(Window.orderBy(F.desc("r"), "mask")).alias("n"), r6(F.percent_rank().over(Window.orderBy("r"))).alias("pr"), r6(F.col("r") - F.lag("r").over(up)).alias("step"))


@query(f"{_WORD_C} SELECT m AS mask, round(sum(round(c, 9)) OVER (PARTITION BY size ORDER BY m ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) + 0.0 AS running FROM c WHERE size IN (2, 3)")
def op_running_frame(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("size").orderBy("mask").rowsBetween(-4, 0)
    return _word_sets(spark, d).select("mask", r6(F.sum(F.round("c", 9)).over(w)).alias("running"))


@query(f"{_WORD_C} SELECT m AS mask, (SELECT sum(f)::BIGINT FROM feats WHERE fm & m <> 0) AS member_sum, (SELECT count(*)::INT FROM feats WHERE fm & m <> 0 AND f % 2 = 0) AS even_members FROM c WHERE size = 3")
def op_array_members(spark: SparkSession, d: str) -> DataFrame:
    c = _word_sets(spark, d).where("size = 3")
    total = F.aggregate("members", F.lit(0).cast("long"), lambda a, m: a + m)
    return c.select("mask", total.alias("member_sum"), F.size(F.filter("members", lambda m: m % 2 == 0)).alias("even_members"))


@query(f"{_WORD_C}, names(f, name) AS (VALUES {', '.join(f'({i}, {n!r})' for i, n in enumerate([*X.WORDS, 'en']))}) SELECT m AS mask, (SELECT string_agg(name, '+' ORDER BY feats.f) FROM feats JOIN names USING (f) WHERE fm & m <> 0) AS label FROM c WHERE size = 3")
def op_set_labels(spark: SparkSession, d: str) -> DataFrame:
    names = F.array(*map(F.lit, [*X.WORDS, "en"]))
    return _word_sets(spark, d).where("size = 3").select("mask", F.array_join(F.transform("members", lambda m: F.get(names, m)), "+").alias("label"))


@query(O.codes_of("events", [("k50", "(CAST(json_extract(props, '$.k') AS DOUBLE) >= 50)"), ("big", "(value > 50)"), ("view", "(event_type = 'view')")]))
def op_json_flag(spark: SparkSession, d: str) -> DataFrame:
    return bind(S.table(spark, d, "events"), X._specs(X.json_bits())).codes.select("code", "w")


@query("SELECT month(l_shipdate)::INT AS month, sum(CASE WHEN l_shipdate >= TIMESTAMP '1998-05-24' THEN 1 ELSE 0 END)::BIGINT AS late, count(*)::BIGINT AS n FROM lineitem GROUP BY 1")
def op_date_bits(spark: SparkSession, d: str) -> DataFrame:
    late = F.expr(X.SHIP).cast("long")
    return S.table(spark, d, "lineitem").groupBy(F.month("l_shipdate").cast("int").alias("month")).agg(F.sum(late).alias("late"), F.count(F.lit(1)).alias("n"))


@query("WITH r AS (SELECT min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM orders) SELECT ((o_totalprice >= lo + (hi - lo) * 1 / 5)::INT + (o_totalprice >= lo + (hi - lo) * 2 / 5)::INT + (o_totalprice >= lo + (hi - lo) * 3 / 5)::INT + (o_totalprice >= lo + (hi - lo) * 4 / 5)::INT)::INT AS bin, count(*)::BIGINT AS n FROM orders CROSS JOIN r GROUP BY 1")
def op_trait_bins(spark: SparkSession, d: str) -> DataFrame:
    o = S.table(spark, d, "orders").select("o_totalprice")
    lo, hi = o.agg(F.min("o_totalprice"), F.max("o_totalprice")).first()
    return o.groupBy(F.expr(encoders.bin_trait("o_totalprice", [f"{c!r}D" for c in encoders.equal_width_cuts(lo, hi)])).cast("int").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH codes AS ({O.codes_of('lineitem', X.LINE_BITS[:7])}) SELECT code AS mask, s::BIGINT AS sub, bit_count(s)::INT AS size FROM codes, range(1, 128) r(s) WHERE (s & code) = s AND s <> code")
def op_udtf_submasks(spark: SparkSession, d: str) -> DataFrame:
    """Submasks of the codes that the first seven bits of lines take."""
    register_sql(spark)
    X.lines(spark, d, [n for n, _ in X.LINE_BITS[:7]]).codes.select("code").createOrReplaceTempView("short_codes")
    return spark.sql("SELECT t.code AS mask, s.sub, s.size FROM short_codes t, LATERAL submasks(t.code) s")


@query(O.irreducible(O.LINES, M, ALPHA, BETA, 4))
def op_udtf_irreducible(spark: SparkSession, d: str) -> DataFrame:
    register_sql(spark)
    X.lines(spark, d).codes.createOrReplaceTempView("line_codes")
    return spark.sql("SELECT mask, size, round(c, 6) + 0D AS c FROM irreducible_sets(TABLE(line_codes) WITH SINGLE PARTITION, 0.2D, 0.8D, 4)")


@query(f"{O.lattice(O.LINES, M, 2)} SELECT m AS mask, round(h, 6) + 0.0 AS h FROM c WHERE size = 2")
def op_udaf_entropy(spark: SparkSession, d: str) -> DataFrame:
    from ..functions.sqlapi import entropy_agg
    from ..operators.counts import contingency

    ds = X.lines(spark, d)
    return contingency(ds, info.all_sets(ds, [2])).groupBy("mask").agg(entropy_agg("n").alias("h")).select("mask", r6("h").alias("h"))


_SUPPLIED = "SELECT l_suppkey AS supplier, count(*) AS n, sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS k, bit_or(CASE WHEN l_returnflag = 'R' AND l_quantity >= 49 THEN {bit} ELSE {zero} END) AS mask FROM lineitem GROUP BY 1"


@query(f"WITH t AS ({_SUPPLIED.format(bit='1::BIGINT << l_linenumber', zero='0::BIGINT')}) SELECT supplier, k::BIGINT AS k, round(CASE WHEN k = 0 THEN 0 ELSE k / n::DOUBLE * log2(n / k::DOUBLE) END, 6) + 0.0 AS f, round(CASE WHEN k = 0 OR k = n THEN 0 ELSE -(k / n::DOUBLE * log2(k / n::DOUBLE) + (1 - k / n::DOUBLE) * log2(1 - k / n::DOUBLE)) END, 6) + 0.0 AS h, coalesce((SELECT string_agg(i::VARCHAR, '+' ORDER BY i) FROM range(0, 62) q(i) WHERE (mask >> i) & 1 = 1), '') AS label FROM t")
def op_sql_functions(spark: SparkSession, d: str) -> DataFrame:
    """Each supplier's returned lines: their term and entropy, and the line numbers of large ones as a set."""
    register_sql(spark)
    S.table(spark, d, "lineitem").createOrReplaceTempView("supplied_lines")
    t = _SUPPLIED.format(bit="shiftleft(1L, l_linenumber)", zero="0L").replace("lineitem", "supplied_lines")
    return spark.sql(f"SELECT supplier, k, round(f_term(CAST(k AS DOUBLE), CAST(n AS DOUBLE)), 6) + 0D AS f, round(binary_entropy(k / n), 6) + 0D AS h, set_label(mask) AS label FROM ({t})")


@query(O.LINES)
def op_roundtrip_csv_json_parquet(spark: SparkSession, d: str) -> DataFrame:
    """Codes written and read again in three formats, through a folder that the executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.sql.warehouse.dir")
    path = f"{base.rstrip('/')}/roundtrip-{uuid.uuid4().hex}"
    df = X.lines(spark, d).codes.select("code", "w")
    for kind in ("csv", "json", "parquet"):
        (df.write.option("header", "true") if kind == "csv" else df.write).format(kind).save(f"{path}/{kind}")
        df = S.read_matrix(spark, f"{path}/{kind}", kind, "code long, w long").select("code", "w")
    return df


@query("SELECT conv_id, max(CASE WHEN role = 'user' THEN 1 ELSE 0 END)::INT AS user, max(CASE WHEN role = 'assistant' THEN 1 ELSE 0 END)::INT AS assistant, max(CASE WHEN role = 'system' THEN 1 ELSE 0 END)::INT AS system FROM conversations GROUP BY 1")
def op_transactions(spark: SparkSession, d: str) -> DataFrame:
    return S.read_transactions(S.table(spark, d, "conversations"), "conv_id", "role", ["user", "assistant", "system"])


@query(f"{O.lattice(O.LINES, M, 2)}, s AS (SELECT f, fm FROM feats WHERE f IN (0, 3, 10)) SELECT count(*)::BIGINT AS features, (SELECT count(DISTINCT code & 1033) FROM codes)::BIGINT AS codes FROM s")
def select_features(spark: SparkSession, d: str) -> DataFrame:
    ds = X.lines(spark, d).select(P3)
    return ds.codes.agg(F.lit(len(ds.features)).cast("long").alias("features"), F.count(F.lit(1)).alias("codes"))


def _wide(select: str, m: int = 129, triples: str = "SELECT 0 AS a, 1 AS b, 2 AS c") -> str:
    return f"{O.wide(m, triples)} {select}"


@query(_wide("SELECT i::INT AS i, j::INT AS j, n11, (ni + nj - 2 * n11)::BIGINT AS ham, round(c, 6) + 0.0 AS mi FROM two"))
def wide_pairs(spark: SparkSession, d: str) -> DataFrame:
    """All pairs of features over more than one word."""
    return _pairs(X.signs(spark, d))


_DRAWN = O.drawn(129, 10_000)


def _names(names: tuple[str, ...] = ("a", "b", "c")) -> list[Column]:
    return [F.get("members", F.lit(i)).alias(n) for i, n in enumerate(names)]


@query(_wide("SELECT a::INT AS a, b::INT AS b, c::INT AS c, round(ci, 6) + 0.0 AS score, round(cume_dist() OVER (ORDER BY round(ci, 9)), 6) + 0.0 AS cdf FROM three", triples=_DRAWN))
def sampled_triple_cdf(spark: SparkSession, d: str) -> DataFrame:
    """Ten thousand random triples of 129 features, and how strong they are."""
    return tuning.c_cdf(X.signs(spark, d)).select(*_names(), r6("c").alias("score"), r6("cdf").alias("cdf"))


@query(_wide(", q AS (SELECT quantile_cont(ci, 0.6) AS beta, quantile_cont(gap, 0.6) AS width FROM three) SELECT round(beta - width, 6) + 0.0 AS alpha, round(beta, 6) + 0.0 AS beta, (beta - width > 0 AND width > 0) AS valid FROM q", triples=_DRAWN))
def sampled_thresholds(spark: SparkSession, d: str) -> DataFrame:
    return tuning.suggest_thresholds(X.signs(spark, d), 0.4).select(r6("alpha").alias("alpha"), r6("beta").alias("beta"), "valid")


_WITH_TARGET = "SELECT x.f AS a, y.f AS b, 128 AS c FROM range(128) x(f), range(128) y(f) WHERE x.f < y.f"


@query(_wide(f"SELECT a::INT AS a, b::INT AS b, c::INT AS c, round(ci, 6) + 0.0 AS score, round(greatest(cab, cac, cbc), 6) + 0.0 AS max_sub_c FROM three WHERE ci >= {BETA} - 1e-9 AND greatest(cab, cac, cbc) <= {ALPHA} + 1e-9", triples=_WITH_TARGET))
def wide_targeted(spark: SparkSession, d: str) -> DataFrame:
    return search.mine_targeted(X.signs(spark, d), 128, ALPHA, BETA, 3).where("size = 3").select(*_names(), r6("c").alias("score"), r6("max_sub_c").alias("max_sub_c"))


_POOL = "(SELECT unnest(list_append(range(64), 128)) AS f)"
_EVERY = f"SELECT x.f AS a, y.f AS b, z.f AS c FROM {_POOL} x, {_POOL} y, {_POOL} z WHERE x.f < y.f AND y.f < z.f"


def _wide_found(spark: SparkSession, d: str) -> Dataset:
    """64 signs and the planted parity: 65 features, more than a word holds."""
    return X.signs(spark, d).select([*range(64), 128])


_EVERY_SQL = _wide(f"SELECT a::INT AS a, b::INT AS b, c::INT AS c, round(ci, 6) + 0.0 AS score FROM three WHERE ci >= {BETA} - 1e-9 AND greatest(cab, cac, cbc) <= {ALPHA} + 1e-9", triples=_EVERY)


def _triples(sets: DataFrame) -> DataFrame:
    return sets.where("size = 3").select(*[F.when(c == 64, 128).otherwise(c).cast("int").alias(n) for c, n in zip((F.get("members", F.lit(i)) for i in range(3)), "abc", strict=True)], r6("c").alias("score"))


@query(_EVERY_SQL)
def wide_exhaustive(spark: SparkSession, d: str) -> DataFrame:
    return _triples(search.mine_exhaustive(_wide_found(spark, d), ALPHA, BETA, 3))


@query(_EVERY_SQL)
def wide_levelwise(spark: SparkSession, d: str) -> DataFrame:
    return _triples(search.mine_levelwise(_wide_found(spark, d), ALPHA, BETA, 3).sets)


@query(_EVERY_SQL)
def wide_depth_first(spark: SparkSession, d: str) -> DataFrame:
    return _triples(search.mine_depth_first(_wide_found(spark, d), ALPHA, BETA, 3).sets)


@query(_wide("SELECT a::INT AS a, b::INT AS b, c::INT AS c, n111 AS support, round(n111 / greatest(na, nb, nc)::DOUBLE, 6) + 0.0 AS all_confidence, round(n111 / (na + nb + nc - ab - ac - bc + n111)::DOUBLE, 6) + 0.0 AS coherence FROM three", triples=_DRAWN))
def wide_itemsets(spark: SparkSession, d: str) -> DataFrame:
    ds = X.signs(spark, d)
    return baselines.itemset_measures(ds, tuning.sample_sets(ds)).select(*_names(), "support", r6("all_confidence").alias("all_confidence"), r6("coherence").alias("coherence"))


@query(_wide("SELECT i::INT AS i, j::INT AS j, n11 AS support, round(n11 / greatest(ni, nj)::DOUBLE, 6) + 0.0 AS all_confidence FROM two WHERE n11 / greatest(ni, nj)::DOUBLE >= 0.5 - 1e-9"))
def wide_patterns(spark: SparkSession, d: str) -> DataFrame:
    return baselines.mine_patterns(X.signs(spark, d), "all_confidence", 0.5, 2).select(*_names(("i", "j")), "support", r6("all_confidence").alias("all_confidence"))


_SOME = "SELECT * FROM (VALUES (2, 39, 128), (0, 70, 127), (5, 64, 90)) v(a, b, c)"
_CELL_N = ("(CASE WHEN x = 1 THEN {0} ELSE k - {0} END)", "(CASE WHEN x = 1 AND y = 1 THEN {2} WHEN x = 1 THEN {0} - {2} WHEN y = 1 THEN {1} - {2} ELSE k - {0} - {1} + {2} END)")


def _product() -> str:
    """The superposition of a triple's pairs at cell (x, y, z), by counts."""
    one = lambda n, x: _CELL_N[0].format(n).replace("x =", f"{x} =")
    two = lambda a, b, ab, x, y: _CELL_N[1].format(a, b, ab).replace("x =", "<x> =").replace("y =", "<y> =").replace("<x>", x).replace("<y>", y)
    up = " * ".join((two("na", "nb", "ab", "x", "y"), two("na", "nc", "ac", "x", "z"), two("nb", "nc", "bc", "y", "z")))
    return f"({up}) / ({' * '.join((one('na', 'x'), one('nb', 'y'), one('nc', 'z')))}) / 1.0"


@query(_wide(f""", cell AS (SELECT x, y, z FROM range(2) r(x), range(2) s(y), range(2) u(z)), q AS (SELECT a, b, c, x, y, z, {_product()} AS q,
 CASE x + 2 * y + 4 * z WHEN 7 THEN n111 WHEN 3 THEN ab - n111 WHEN 5 THEN ac - n111 WHEN 6 THEN bc - n111 WHEN 1 THEN na - ab - ac + n111 WHEN 2 THEN nb - ab - bc + n111 WHEN 4 THEN nc - ac - bc + n111 ELSE k - na - nb - nc + ab + ac + bc - n111 END / k AS p FROM three, cell, k),
 s AS (SELECT a, b, c, sum(q) AS s FROM q GROUP BY 1, 2, 3) SELECT a::INT AS a, b::INT AS b, c::INT AS c, round(sum(CASE WHEN p > 0 THEN p * log2(p / (q / s)) ELSE 0 END), 6) + 0.0 AS kl FROM q JOIN s USING (a, b, c) GROUP BY 1, 2, 3""", triples=_SOME))
def wide_superposition_kl(spark: SparkSession, d: str) -> DataFrame:
    ds = X.signs(spark, d)
    sets = info.sets_frame(ds, [(2, 39, 128), (0, 70, 127), (5, 64, 90)])
    return significance.interaction_strength(ds, sets).join(sets, "mask").select(*_names(), r6("kl").alias("kl"))


_KEPT = f"""WITH t AS ({_TOKENS}), n AS (SELECT token, count(*) AS ones FROM t GROUP BY 1), k AS (SELECT count(*)::DOUBLE AS k FROM documents),
 kept AS (SELECT token, ones, (row_number() OVER (ORDER BY token) - 1)::INT AS f FROM n CROSS JOIN k WHERE ones < k AND -(ones / k * log2(ones / k) + (k - ones) / k * log2((k - ones) / k)) >= 0.6 - 1e-9)"""
_HF = "CASE WHEN ({0}) <= 0 THEN 0 ELSE ({0}) / k * log2(k / ({0})) END"
_PAIR_MI = " + ".join(_HF.format(x) for x in ("ni", "k - ni", "nj", "k - nj")) + " - (" + " + ".join(_HF.format(x) for x in ("n11", "ni - n11", "nj - n11", "k - ni - nj + n11")) + ")"


@query(f"""{_KEPT}, one AS (SELECT doc_id, f, ones FROM t JOIN kept USING (token)), met AS (SELECT a.f AS i, b.f AS j, count(*) AS n11 FROM one a JOIN one b ON a.doc_id = b.doc_id AND a.f < b.f GROUP BY 1, 2),
 p AS (SELECT a.f AS i, b.f AS j, a.ones AS ni, b.ones AS nj, coalesce(n11, 0) AS n11 FROM kept a JOIN kept b ON a.f < b.f LEFT JOIN met ON met.i = a.f AND met.j = b.f)
 SELECT i, j, n11::BIGINT AS n11, round(greatest({_PAIR_MI}, 0), 6) + 0.0 AS mi FROM p CROSS JOIN k""")
def wide_vocabulary_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of all tokens that the prefilter keeps, however many words of bits they would take: from transactions."""
    docs = S.table(spark, d, "documents").select("doc_id", "text")
    n = docs.count()
    one = docs.select("doc_id", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-z][a-z]+)"), F.lit(1)))).alias("token"))
    ones = one.groupBy("token").agg(F.count(F.lit(1)).alias("ones"))
    # each kept token is in a seventh of the documents or more, so there are at most seven times as many as a document has on the average
    kept = ones.where(V.binary_entropy(F.col("ones") / F.lit(float(n))) >= 0.6 - V.EPS)
    numbered = kept.select("token", (F.row_number().over(Window.orderBy("token")) - 1).cast("int").alias("f"))
    rows = one.join(numbered, "token")
    return pairs.pair_stats_sparse(rows, "doc_id", "f", n).select("i", "j", "n11", r6("mi").alias("mi"))


@query(f"{O.lattice(O.LINES, M, 5)} SELECT m AS mask, round(c, 6) + 0.0 AS c, (SELECT 3 * sum(w) FROM codes)::BIGINT AS rows FROM c WHERE m IN (1033, 2210, 4932)")
def replicated_rows(spark: SparkSession, d: str) -> DataFrame:
    """Every row three times: the same measures over thrice the rows."""
    ds = bind(synth.scale_up(S.table(spark, d, "lineitem"), 3), X._specs(X.LINE_BITS))
    return info.multi_information(ds, _planted(ds)).select("mask", r6("c").alias("c"), F.lit(ds.rows).cast("long").alias("rows"))


def _stream(spark: SparkSession, d: str) -> DataFrame:
    """All event files as one finite stream, whatever their order."""
    return S.read_event_stream(spark, f"{d}/events*.parquet", "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string")


@query(SQL["window_pair_mi"])
def stream_window_mi(spark: SparkSession, d: str) -> DataFrame:
    """The windows of window_pair_mi from a replay of the event files as a stream."""
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    present = windows.presence(_stream(spark, d), X.KINDS, "1 day", watermark=None).select("w_start", "user", "code")
    whole = windows.replayed(present, f"{base}/out", f"{base}/state", ["w_start", "user"])
    out = windows.multi_information_of(windows.code_counts(whole), _MASKS)
    return out.select(F.date_format("w_start", "yyyy-MM-dd").alias("day"), "mask", "rows", r6("c").alias("c"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, (list_position(" + str(list(X.KINDS)) + ", event_type) - 1)::BIGINT AS code, count(*)::BIGINT AS n FROM events WHERE event_type IN (" + ", ".join(map(repr, X.KINDS)) + ") GROUP BY 1, 2")
def stream_running_counts(spark: SparkSession, d: str) -> DataFrame:
    """The last running count of each kind of event in each day of the same stream."""
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    kinds = F.array(*map(F.lit, X.KINDS))
    e = _stream(spark, d).where(F.col("event_type").isin(*X.KINDS))
    coded = e.select(F.date_trunc("day", "ts").cast("timestamp").alias("w_start"), (F.array_position(kinds, F.col("event_type")) - 1).cast("long").alias("code"))
    out = windows.replayed(windows.running_counts(coded), f"{base}/out", f"{base}/state", ["w_start", "code"])
    return out.select(F.date_format("w_start", "yyyy-MM-dd").alias("day"), "code", "n")


@query("SELECT 'children' AS move, (p + (1 << x))::BIGINT AS mask FROM (VALUES (384, 8)) v(p, top), range(0, 13) r(x) WHERE x > top UNION ALL SELECT 'siblings', (128 + (1 << x))::BIGINT FROM range(0, 13) r(x) WHERE x > 7 AND x <> 8 UNION ALL SELECT 'subtree', s::BIGINT FROM range(1, 8192) r(s) WHERE (s & 1024) <> 0 AND (s & 1023) = 0 AND bit_count(s) BETWEEN 2 AND 3")
def tree_moves(spark: SparkSession, d: str) -> DataFrame:
    """Children and siblings of the node of features 7 and 8, and what is below feature 10 down to two more members."""
    ds = X.lines(spark, d)
    tag = lambda df, move: df.select(F.lit(move).alias("move"), "mask")
    return tag(lattice.children(ds, [7, 8]), "children").unionByName(tag(lattice.siblings(ds, [7, 8]), "siblings")).unionByName(tag(lattice.subtree(ds, [10], 2), "subtree"))


@query("SELECT l_orderkey, l_linenumber FROM lineitem ORDER BY md5(l_orderkey || ':' || l_linenumber || ':0'), l_orderkey, l_linenumber LIMIT 500")
def sampled_rows(spark: SparkSession, d: str) -> DataFrame:
    """Five hundred random rows: the sampling operator."""
    return search.sample_rows(S.table(spark, d, "lineitem").select("l_orderkey", "l_linenumber"), ["l_orderkey", "l_linenumber"], 500)


@query("WITH q AS (SELECT quantile_cont(o_totalprice, [0.2, 0.4, 0.6, 0.8]) AS c FROM orders) SELECT (CASE WHEN o_totalprice >= c[1] THEN 1 ELSE 0 END + CASE WHEN o_totalprice >= c[2] THEN 1 ELSE 0 END + CASE WHEN o_totalprice >= c[3] THEN 1 ELSE 0 END + CASE WHEN o_totalprice >= c[4] THEN 1 ELSE 0 END)::INT AS bin, count(*)::BIGINT AS n FROM orders, q GROUP BY 1")
def op_trait_quantiles(spark: SparkSession, d: str) -> DataFrame:
    o = S.table(spark, d, "orders").select("o_totalprice")
    cuts = encoders.quantile_cuts(o, "o_totalprice", exact=True)
    return o.groupBy(F.expr(encoders.bin_trait("o_totalprice", [f"{c!r}D" for c in cuts])).cast("int").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
