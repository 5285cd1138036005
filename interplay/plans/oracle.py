"""SQL texts for an independent engine: every set of a fixture counted from its masks, without any of the search logic."""

from __future__ import annotations

from collections.abc import Sequence

from ..sources.encoders import xor_of
from ..sources.synth import EMBEDDED
from . import fixtures as X


def code_text(bits: Sequence[tuple[str, str]], fields: Sequence[str] = ()) -> str:
    """The packed code: one bit per boolean, then the fields at the given shifts."""
    parts = [f"CASE WHEN {sql} THEN {1 << i} ELSE 0 END" for i, (_, sql) in enumerate(bits)]
    return " + ".join([*parts, *fields])


def codes_of(source: str, bits: Sequence[tuple[str, str]], fields: Sequence[str] = (), where: str = "") -> str:
    return f"SELECT ({code_text(bits, fields)})::BIGINT AS code, count(*)::BIGINT AS w FROM {source} {where} GROUP BY 1"


LINES = codes_of("lineitem", X.LINE_BITS)
LADDER = codes_of("lineitem", X.ladder_bits())
WORDS = codes_of("documents", X.word_bits("regexp_matches"))
LABELLED = codes_of("documents JOIN labels USING (doc_id)", [*X.word_bits("regexp_matches"), ("quality", "(quality = 1)")])
CLASSED = codes_of("lineitem", X.LINE_BITS[:10], [f"{X.class_label()} * 1024"])
STAR = codes_of(X.STAR_FROM, X.STAR_BITS, [f"{X.PRIORITY} * 512"])
DAYS = "SELECT user_id, date_trunc('day', ts) AS day, " + ", ".join(f"max(CASE WHEN event_type = '{k}' THEN 1 ELSE 0 END) AS {k}" for k in X.KINDS) + ", max(CASE WHEN value > 50 THEN 1 ELSE 0 END) AS big FROM events GROUP BY 1, 2"
EVENTS = codes_of(f"({DAYS})", [(k, f"({k} = 1)") for k in (*X.KINDS, "big")])
EXAMPLE = "SELECT code::BIGINT AS code, count(*)::BIGINT AS w FROM (VALUES " + ", ".join(f"({c})" for c in X.EXAMPLE) + ") t(code) GROUP BY 1"


def lattice(codes: str, m: int, largest: int | None = None, masks: Sequence[int] | None = None) -> str:
    """CTEs: codes, k, feats(f, fm, single), sets(m, size, s), cells, ent(m, size, h), c(m, size, h, c); m counts features,
    masks gives their bits if not one each."""
    masks = masks or [1 << i for i in range(m)]
    feats = ", ".join(f"({i}, {x}::BIGINT)" for i, x in enumerate(masks))
    return f"""WITH codes AS ({codes}), k AS (SELECT sum(w)::DOUBLE AS k FROM codes),
 feats AS (SELECT * FROM (VALUES {feats}) t(f, fm)),
 sets AS (SELECT s, (bit_count(s))::INT AS size, bit_or(fm)::BIGINT AS m FROM range(1, {1 << m}) r(s) JOIN feats ON (s >> f) & 1 = 1 WHERE bit_count(s) <= {largest or m} GROUP BY s),
 cells AS (SELECT m, code & m AS cell, sum(w)::BIGINT AS n FROM codes CROSS JOIN sets GROUP BY 1, 2),
 ent AS (SELECT sets.m, s, size, h FROM sets JOIN (SELECT m, greatest(log2(max(k)) - sum(n * log2(n)) / max(k), 0) AS h FROM cells CROSS JOIN k GROUP BY 1) USING (m)),
 c AS (SELECT e.m, e.s, e.size, e.h, greatest(sum(o.h) - e.h, 0) AS c FROM ent e JOIN ent o ON o.size = 1 AND (o.s & e.s) <> 0 GROUP BY 1, 2, 3, 4)"""


def subsets(alpha: float) -> str:
    """CTE worst: the largest c of a maximal subset of each set."""
    return " , worst AS (SELECT a.s, max(b.c) AS most FROM c a JOIN c b ON b.size = a.size - 1 AND (b.s & a.s) = b.s GROUP BY 1)"


def irreducible(codes: str, m: int, alpha: float, beta: float, largest: int, masks: Sequence[int] | None = None, extra: str = "") -> str:
    return f"""{lattice(codes, m, largest, masks)} {subsets(alpha)}
 SELECT c.m AS mask, size, round(c, 6) + 0.0 AS c FROM c JOIN worst USING (s) WHERE size > 1 AND c >= {beta} - 1e-9 AND most <= {alpha} + 1e-9 {extra}"""


#: CTE pairs(i, j, n11, ham, mi) after lattice().
PAIRS = """ , pairs AS (SELECT a.f AS i, b.f AS j, coalesce(max(x.n), 0)::BIGINT AS n11, (max(na.n) + max(nb.n) - 2 * coalesce(max(x.n), 0))::BIGINT AS ham, max(c.c) AS mi, max(c.h) AS h2
 FROM feats a JOIN feats b ON a.f < b.f JOIN c ON c.m = a.fm | b.fm LEFT JOIN cells x ON x.m = c.m AND x.cell = c.m LEFT JOIN cells na ON na.m = a.fm AND na.cell = a.fm LEFT JOIN cells nb ON nb.m = b.fm AND nb.cell = b.fm GROUP BY 1, 2)"""


def _ft(x: str) -> str:
    return f"CASE WHEN ({x}) <= 0 THEN 0 ELSE ({x}) / k * log2(k / ({x})) END"


def _h(*cells: str) -> str:
    return "(" + " + ".join(_ft(c) for c in cells) + ")"


def signs(m: int) -> str:
    bits = ", ".join(f"CASE WHEN {sql} THEN 1 ELSE 0 END" for _, sql in X.sign_bits("embedding[{}]")[:m])
    return f"SELECT [{bits}] AS v FROM embeddings"


def chain(rows: int, features: int, flip: float, seed: int) -> str:
    """The rows of synth.marker_chain()."""
    coins = ", ".join(f"CASE WHEN {coin(str(f), seed, 0.5 if f == 0 else flip)} THEN 1 ELSE 0 END" for f in range(features))
    return f"SELECT list_transform(range({features}), lambda f: list_sum(x[1:f + 1]) % 2) AS v FROM (SELECT [{coins}] AS x FROM range({rows}) t(r))"


def wide(m: int, triples: str, rows: str | None = None) -> str:
    """CTEs over rows of any number of bits: k, one(f, n, h), two(i, j, n11, h, c), three(a, b, c, n111, h, ci, gap) of the sets that
    the query `triples` lists as a < b < c."""
    three = _h("n111", "ab - n111", "ac - n111", "bc - n111", "na - ab - ac + n111", "nb - ab - bc + n111", "nc - ac - bc + n111", "k - na - nb - nc + ab + ac + bc - n111")
    return f"""WITH rows_ AS ({rows or signs(m)}), k AS (SELECT count(*)::DOUBLE AS k FROM rows_),
 one AS (SELECT f, n, {_h("n", "k - n")} AS h FROM (SELECT f, sum(v[f + 1])::BIGINT AS n FROM rows_, range({m}) r(f) GROUP BY 1), k),
 two AS (SELECT i, j, n11, {_h("n11", "a.n - n11", "b.n - n11", "k - a.n - b.n + n11")} AS h, greatest(a.h + b.h - {_h("n11", "a.n - n11", "b.n - n11", "k - a.n - b.n + n11")}, 0) AS c, a.n AS ni, b.n AS nj
  FROM (SELECT i, j, sum(v[i + 1] * v[j + 1])::BIGINT AS n11 FROM rows_, range({m}) r(i), range({m}) s(j) WHERE i < j GROUP BY 1, 2) JOIN one a ON a.f = i JOIN one b ON b.f = j, k),
 t AS ({triples}),
 three AS (SELECT *, greatest(ha + hb + hc - h, 0) AS ci, greatest(ha + hb + hc - h, 0) - greatest(cab, cac, cbc) AS gap FROM (SELECT q.*, {three} AS h FROM
  (SELECT t3.*, oa.n AS na, ob.n AS nb, oc.n AS nc, oa.h AS ha, ob.h AS hb, oc.h AS hc, ab.n11 AS ab, ac.n11 AS ac, bc.n11 AS bc, ab.c AS cab, ac.c AS cac, bc.c AS cbc
   FROM (SELECT a, b, c, sum(v[a + 1] * v[b + 1] * v[c + 1])::BIGINT AS n111 FROM rows_, t GROUP BY 1, 2, 3) t3
   JOIN one oa ON oa.f = t3.a JOIN one ob ON ob.f = t3.b JOIN one oc ON oc.f = t3.c JOIN two ab ON ab.i = t3.a AND ab.j = t3.b JOIN two ac ON ac.i = t3.a AND ac.j = t3.c JOIN two bc ON bc.i = t3.b AND bc.j = t3.c) q, k))"""


def drawn(m: int, draws: int, seed: int = 0) -> str:
    """The triples that tuning.sample_sets() draws."""
    x = lambda k: f"(('0x' || substr(md5(d || ':{k}:{seed}'), 1, 12))::BIGINT % {m - 3 + k + 1})"
    return f"""SELECT DISTINCT list_sort([p0, p1, p2])[1] AS a, list_sort([p0, p1, p2])[2] AS b, list_sort([p0, p1, p2])[3] AS c FROM
  (SELECT p0, p1, CASE WHEN x2 IN (p0, p1) THEN {m - 1} ELSE x2 END AS p2 FROM (SELECT x0 AS p0, CASE WHEN x1 = x0 THEN {m - 2} ELSE x1 END AS p1, x2 FROM
  (SELECT {x(0)} AS x0, {x(1)} AS x1, {x(2)} AS x2 FROM range({draws}) r(d))))"""


def coin(feature: str, seed: int, p: float) -> str:
    """synth.coin() in a query with a column r."""
    return f"(('0x' || substr(md5(r || ':' || {feature} || ':{seed}'), 1, 5))::INT < {int(p * (1 << 20))})"


def violations(codes: str, m: int) -> str:
    """kind, cases, bad: how many intervals of each bound there are among sets of at most four members, and how many c lies outside of."""
    u, coin_h = "(1 / k * log2(k) + (k - 1) / k * log2(k / (k - 1)))", "(CASE WHEN ham <= 0 OR ham >= k THEN 0 ELSE -(ham / k * log2(ham / k) + (k - ham) / k * log2((k - ham) / k)) END)"
    out = "count(*)::BIGINT AS cases, count(*) FILTER (c < lb - 1e-9 OR c > ub + 1e-9)::BIGINT AS bad"
    return f"""{lattice(codes, m, 4)} {PAIRS}, ham AS (SELECT i, j, ham FROM pairs UNION ALL SELECT j, i, ham FROM pairs),
 grown AS (SELECT b.m, b.c, a.c AS pc, x.h, min(ham.ham * {u}) AS paper, min({coin_h}) AS tight FROM c a JOIN feats f ON (a.m & f.fm) = 0 JOIN c x ON x.m = f.fm JOIN c b ON b.m = a.m | f.fm JOIN ham ON ham.i = f.f AND (a.m & (1 << ham.j)) <> 0 CROSS JOIN k WHERE a.size IN (2, 3) GROUP BY a.m, f.f, b.m, b.c, a.c, x.h),
 swapped AS (SELECT b.c, a.c AS oc, hn.h - ho.h AS shift, ham.ham * {u} AS paper, {coin_h} AS tight FROM c a JOIN c b ON a.size = b.size AND a.size IN (3, 4) AND bit_count(a.m & b.m) = a.size - 1 JOIN feats fo ON fo.fm = a.m & ~b.m JOIN feats fn ON fn.fm = b.m & ~a.m
  JOIN c ho ON ho.m = fo.fm JOIN c hn ON hn.m = fn.fm JOIN ham ON ham.i = fo.f AND ham.j = fn.f CROSS JOIN k WHERE fo.fm > (a.m & b.m) AND fn.fm > (a.m & b.m)),
 sub AS (SELECT s.m, s.c, max(x.c + y.c - coalesce(z.c, 0)) AS lb FROM c s JOIN feats fx ON (s.m & fx.fm) <> 0 JOIN feats fy ON (s.m & fy.fm) <> 0 AND fx.f < fy.f JOIN c x ON x.m = s.m - fx.fm JOIN c y ON y.m = s.m - fy.fm LEFT JOIN c z ON z.m = s.m - fx.fm - fy.fm WHERE s.size IN (3, 4) GROUP BY 1, 2),
 b AS (SELECT 'pair' AS kind, s.c, sum(p.mi) / (s.size - 1) AS lb, max(t.h) - max(p.h2) AS ub FROM c s JOIN (SELECT s.m, sum(o.h) AS h FROM c s JOIN c o ON o.size = 1 AND (o.m & s.m) <> 0 GROUP BY 1) t ON t.m = s.m JOIN pairs p ON (s.m & (1 << p.i)) <> 0 AND (s.m & (1 << p.j)) <> 0 WHERE s.size IN (3, 4) GROUP BY s.m, s.c, s.size
  UNION ALL SELECT 'adding paper', c, greatest(pc + h - paper, 0), pc + h FROM grown UNION ALL SELECT 'adding tight', c, greatest(pc + h - tight, pc), pc + h FROM grown
  UNION ALL SELECT 'replacing paper', c, greatest(oc + shift - paper, 0), oc + shift + paper FROM swapped UNION ALL SELECT 'replacing tight', c, greatest(oc + shift - tight, 0), oc + shift + tight FROM swapped
  UNION ALL SELECT 'submodular', c, greatest(lb, 0), c FROM sub)
 SELECT kind, {out} FROM b GROUP BY 1"""


def embedded(noise: float, seed: int, rows: int = 150, features: int = 15) -> str:
    """The codes of synth.embedded_patterns()."""
    free = [f for f in range(1, features + 1) if f not in EMBEDDED]
    clean = ", ".join(f"{coin(str(f), seed, 0.5)} AS c{f}" for f in free)
    parts = [xor_of(*[f"c{m}" for m in EMBEDDED[f]]) if f in EMBEDDED else f"c{f}" for f in range(1, features + 1)]
    return codes_of(f"(SELECT r, {clean} FROM range({rows}) t(r))", [(f"f{f}", xor_of(part, coin(str(1000 + f), seed, noise))) for f, part in enumerate(parts, 1)])
