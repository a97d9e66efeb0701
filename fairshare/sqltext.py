"""SQL that says the same as the plans: games, portable draws and estimators, for engines that share md5 and windows."""

from __future__ import annotations

from fairshare.plans.sizes import cuts, harmonic, probabilities

PLAYERS = {
    "vote12": "SELECT n_nationkey::INTEGER AS id, count(*) AS w FROM nation JOIN customer ON c_nationkey = n_nationkey WHERE n_nationkey < 12 GROUP BY 1",
    "air12": "SELECT p_partkey::INTEGER AS id, p_size AS w FROM part WHERE p_partkey < 12",
    "vote25": "SELECT n_nationkey::INTEGER AS id, count(c_custkey) AS w FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey GROUP BY 1",
    "types6": "SELECT (row_number() OVER (ORDER BY p_type) - 1)::INTEGER AS id, w FROM (SELECT p_type, count(*) AS w FROM part GROUP BY p_type)",
    "mix6": "SELECT (row_number() OVER (ORDER BY p_type) - 1)::INTEGER AS id, w FROM (SELECT p_type, count(*) AS w FROM part GROUP BY p_type)",
    "regions": "SELECT n_regionkey::INTEGER AS id, sum(round(o_totalprice * 100)::BIGINT) AS w FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1",
}
for _n in (60, 200):
    PLAYERS[f"air{_n}"] = f"SELECT p_partkey::INTEGER AS id, p_size AS w FROM part WHERE p_partkey < {_n}"
#: (utility of the rows of one coalition with w and b, utility of the empty one, number of players)
UTILITY = {
    "vote12": ("CASE WHEN 2 * sum(w * b) >= (SELECT sum(w) FROM players) THEN 1e0 ELSE 0e0 END", "0e0", 12),
    "vote25": ("CASE WHEN 2 * sum(w * b) >= (SELECT sum(w) FROM players) THEN 1e0 ELSE 0e0 END", "0e0", 25),
    "types6": ("CASE WHEN 2 * sum(w * b) >= (SELECT sum(w) FROM players) THEN 1e0 ELSE 0e0 END", "0e0", 6),
    "mix6": ("300e0 * CASE WHEN 2 * sum(w * b) >= (SELECT sum(w) FROM players) THEN 1e0 ELSE 0e0 END + sum(w * b) + 5", "5e0", 6),
    "air12": ("max(w * b)::DOUBLE", "0e0", 12),
    "regions": ("sum(w * b)::DOUBLE", "0e0", 5),
}
TOTAL = {"vote12": "1e0", "vote25": "1e0", "types6": "1e0", "air12": "(SELECT max(w)::DOUBLE FROM players)", "regions": "(SELECT sum(w)::DOUBLE FROM players)"}

for _n in (60, 200):
    UTILITY[f"air{_n}"] = ("max(w * b)::DOUBLE", "0e0", _n)
    TOTAL[f"air{_n}"] = "(SELECT max(w)::DOUBLE FROM players)"


def everything(game: str) -> str:
    """CTEs: players, and values of all coalitions: v(mask, k, u)."""
    u, _, n = UTILITY[game]
    return f"""WITH players AS ({PLAYERS[game]}),
m AS (SELECT range AS mask FROM range({1 << n})),
v AS (SELECT mask, sum(b) AS k, {u} AS u FROM (SELECT mask, w, (mask >> id) & 1 AS b FROM m, players) GROUP BY mask)"""


def exact(game: str) -> str:
    n = UTILITY[game][2]
    return f"""{everything(game)}
SELECT id AS player_id, round(sum(CASE WHEN (mask >> id) & 1 = 1
  THEN u * factorial((k - 1)::INTEGER)::DOUBLE * factorial(({n} - k)::INTEGER)::DOUBLE / factorial({n})::DOUBLE
  ELSE -u * factorial(k::INTEGER)::DOUBLE * factorial(({n} - k - 1)::INTEGER)::DOUBLE / factorial({n})::DOUBLE END), 9) AS phi
FROM v, players GROUP BY id"""


def exact_gaps(game: str) -> str:
    return f"""WITH e AS ({exact(game).replace(', 9) AS phi', ', 12) AS phi')})
SELECT a.player_id AS i, b.player_id AS j, round(a.phi - b.phi, 9) + 0e0 AS gap FROM e a, e b WHERE a.player_id <> b.player_id"""


def draws(game: str, m: int, seed: int, law: str = "pair", start: int = 0, dummy: bool = False) -> str:
    """CTEs: players, mem (t, k, id, w, b) and ev (t, k, u) of portable draws."""
    u, _, n = UTILITY[game]
    sizes = ", ".join(f"({k}, {lo}, {hi})" for k, lo, hi in cuts(probabilities(n, law)))
    pool = f"SELECT id, w FROM players UNION ALL SELECT {n}, 0" if dummy else "SELECT id, w FROM players"
    return f"""WITH players AS ({PLAYERS[game]}),
pool AS ({pool}),
sizes(k, lo, hi) AS (VALUES {sizes}),
d AS (SELECT range AS t, ('0x' || substr(md5('{seed}:k:' || range), 1, 8))::BIGINT AS h FROM range({start}, {start + m})),
dk AS (SELECT t, k FROM d JOIN sizes ON h >= lo AND h < hi),
mem AS (SELECT t, k, id, w, CASE WHEN row_number() OVER (PARTITION BY t ORDER BY md5('{seed}:p:' || t || ':' || id), id) <= k THEN 1 ELSE 0 END AS b FROM dk, pool),
ev AS (SELECT t, k, {u} AS u FROM mem GROUP BY t, k)"""


def pairs(by_size: bool = False) -> str:
    k = "mem_a.k, " if by_size else ""
    return f"""acc AS (SELECT {k}mem_a.id AS i, mem_b.id AS j, count(*) AS n, sum(u) AS s, sum(u * u) AS q FROM mem mem_a JOIN mem mem_b ON mem_a.t = mem_b.t AND mem_a.b = 1 AND mem_b.b = 0 JOIN ev ON ev.t = mem_a.t GROUP BY {k}mem_a.id, mem_b.id)"""


def gap_plain(game: str, m: int, seed: int) -> str:
    n = UTILITY[game][2]
    return f"""{draws(game, m, seed)}, {pairs()}
SELECT id AS player_id, round((coalesce((SELECT sum(s / n) FROM acc WHERE i = id), 0) - coalesce((SELECT sum(s / n) FROM acc WHERE j = id), 0) + {TOTAL[game]}) / {n}, 9) AS phi FROM players"""


def gap_strat(game: str, m: int, seed: int) -> str:
    n = UTILITY[game][2]
    return f"""{draws(game, m, seed)}, {pairs(True)}
SELECT id AS player_id, round(((coalesce((SELECT sum(s / n) FROM acc WHERE i = id), 0) - coalesce((SELECT sum(s / n) FROM acc WHERE j = id), 0)) / {n - 1} + {TOTAL[game]}) / {n}, 9) AS phi FROM players"""


def _start_rows(rows: list[tuple[int, int, list[int]]]) -> str:
    """(t, k, id) of a start's members, as values."""
    return ", ".join(f"({t}, {k}, {i})" for t, k, members in rows for i in members)


def with_start(game: str, rows: list[tuple[int, int, list[int]]], m: int, seed: int, law: str = "pair") -> str:
    """CTEs as :func:`draws`, the coalitions of a start before the ``m`` draws."""
    u, _, _ = UTILITY[game]
    head = draws(game, m, seed, law)
    head = head[: head.rindex("ev AS (")].replace("mem AS (", "drawn AS (")
    return f"""{head}begun(t, k, id) AS (VALUES {_start_rows(rows)}),
mem AS (SELECT * FROM drawn UNION ALL SELECT s.t, s.k, players.id, w, CASE WHEN begun.id IS NULL THEN 0 ELSE 1 END FROM (SELECT DISTINCT t, k FROM begun) s CROSS JOIN players LEFT JOIN begun ON begun.t = s.t AND begun.id = players.id),
ev AS (SELECT t, k, {u} AS u FROM mem GROUP BY t, k)"""


def cover_rows(n: int, seed: int) -> list[tuple[int, int, list[int]]]:
    from fairshare.plans import cover

    return [((1 << 40) + t, k, list(members)) for t, (k, _, members) in enumerate(cover.cover(n, seed))]


def gap_strat_cover(game: str, m: int, seed: int) -> str:
    n = UTILITY[game][2]
    rows = cover_rows(n, seed)
    return f"""{with_start(game, rows, m - len(rows), seed)}, {pairs(True)}
{_stratified(game)}"""


def _stratified(game: str, acc: str = "acc") -> str:
    n = UTILITY[game][2]
    return f"""SELECT id AS player_id, round(((coalesce((SELECT sum(s / n) FROM {acc} WHERE i = id), 0) - coalesce((SELECT sum(s / n) FROM {acc} WHERE j = id), 0)) / {n - 1} + {TOTAL[game]}) / {n}, 9) AS phi FROM players"""


def gap_adaptive(game: str, m: int, seed: int, fixed: bool = False) -> str:
    """A pilot of half the budget with its start; the sizes' summed variances; the rest by the law they give, at random or in fixed numbers
    (whole parts, what is left to the largest remainders)."""
    u, _, n = UTILITY[game]
    rows, m_init = cover_rows(n, seed), m // 2
    law = f"""ends AS (SELECT k, CASE WHEN k = (SELECT max(k) FROM law) THEN 4294967296 ELSE round(upto * 4294967296)::BIGINT END AS hi FROM law),
spans AS (SELECT k, coalesce(lag(hi) OVER (ORDER BY k), 0) AS lo, hi FROM ends),
d2 AS (SELECT range AS t, ('0x' || substr(md5('{seed}:k:' || range), 1, 8))::BIGINT AS h FROM range({m_init}, {m})),
dk2 AS (SELECT t, k FROM d2 JOIN spans ON h >= lo AND h < hi)"""
    if fixed:
        law = f"""ideal AS (SELECT k, {m - m_init} * w0 / (SELECT sum(w0) FROM kept) AS x FROM kept),
ranked AS (SELECT k, floor(x)::BIGINT AS f, row_number() OVER (ORDER BY floor(x) - x, k) AS r FROM ideal),
given AS (SELECT k, f + CASE WHEN r <= {m - m_init} - (SELECT sum(f) FROM ranked) THEN 1 ELSE 0 END AS c FROM ranked),
spans AS (SELECT k, {m_init} + coalesce(sum(c) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS lo, {m_init} + sum(c) OVER (ORDER BY k) AS hi FROM given),
dk2 AS (SELECT range AS t, k FROM range({m_init}, {m}) JOIN spans ON range >= lo AND range < hi)"""
    return f"""{with_start(game, rows, m_init - len(rows), seed)},
mid AS (SELECT k, avg(u) AS v FROM ev GROUP BY k),
cell AS (SELECT a.k, a.id AS i, b.id AS j, count(*) AS n, sum(ev.u - mid.v) AS s, sum((ev.u - mid.v) * (ev.u - mid.v)) AS q FROM mem a JOIN mem b ON a.t = b.t AND a.b = 1 AND b.b = 0 JOIN ev ON ev.t = a.t JOIN mid ON mid.k = a.k GROUP BY 1, 2, 3),
var AS (SELECT k, sum(greatest(q - s * s / n, 0)) FILTER (n > 1) AS sq, sum(n - 1) FILTER (n > 1) AS df, count(*) FILTER (n > 1) AS many, sum(greatest(q - s * s / n, 0) / (n - 1)) FILTER (n > 1) AS seen FROM cell GROUP BY k),
weight AS (SELECT k, sqrt(greatest(0, coalesce(seen, 0) + CASE WHEN df > 0 THEN sq / df ELSE 0 END * ({n * (n - 1)} - many)) / (k * ({n} - k))) AS w0 FROM var),
kept AS (SELECT k, w0 FROM weight WHERE w0 > 1e-9),
law AS (SELECT k, sum(w0) OVER (ORDER BY k) / (SELECT sum(w0) FROM kept) AS upto FROM kept),
{law},
mem2 AS (SELECT t, k, id, w, CASE WHEN row_number() OVER (PARTITION BY t ORDER BY md5('{seed}:p:' || t || ':' || id), id) <= k THEN 1 ELSE 0 END AS b FROM dk2, players),
ev2 AS (SELECT t, k, {u} AS u FROM mem2 GROUP BY t, k),
allm AS (SELECT 0 AS run, t, k, id, b FROM mem UNION ALL SELECT 1, t, k, id, b FROM mem2),
alle AS (SELECT 0 AS run, t, u FROM ev UNION ALL SELECT 1, t, u FROM ev2),
acc AS (SELECT a.k, a.id AS i, b.id AS j, count(*) AS n, sum(u) AS s FROM allm a JOIN allm b ON a.run = b.run AND a.t = b.t AND a.b = 1 AND b.b = 0 JOIN alle ON alle.run = a.run AND alle.t = a.t GROUP BY 1, 2, 3)
{_stratified(game)}"""


def anchor_strat(game: str, m: int, seed: int, anchor: int = 0) -> str:
    """The anchor's row by size; a coalition of the start feeds only the players it is made for."""
    import numpy as np

    from fairshare.functions import kernels

    n = UTILITY[game][2]
    start, masks = kernels.anchor_start(n, seed, anchor)
    rows = [((1 << 40) + t, int(b.sum()), np.flatnonzero(b).tolist()) for t, b in enumerate(start)]
    fed = ", ".join(f"({(1 << 40) + t}, {i})" for t, f in enumerate(masks) for i in np.flatnonzero(f))
    return f"""{with_start(game, rows, m - len(rows), seed, "pair_inner")}, fed(t, id) AS (VALUES {fed}),
side AS (SELECT t, b AS has FROM mem WHERE id = {anchor}),
cell AS (SELECT mem.k, mem.id AS j, has, avg(u) AS v FROM mem JOIN side ON side.t = mem.t AND mem.b <> has JOIN ev ON ev.t = mem.t LEFT JOIN fed ON fed.t = mem.t AND fed.id = mem.id WHERE mem.id <> {anchor} AND (mem.t < {1 << 40} OR fed.t IS NOT NULL) GROUP BY 1, 2, 3),
g AS (SELECT id, coalesce((SELECT sum(CASE WHEN has = 1 THEN v ELSE -v END) FROM cell WHERE j = id), 0) / {n - 1} AS gap FROM players),
a AS (SELECT (sum(gap) + {TOTAL[game]}) / {n} AS own FROM g)
SELECT id AS player_id, round(CASE WHEN id = {anchor} THEN own ELSE own - gap END, 9) AS phi FROM g, a"""


def kernel_wls(game: str, m: int, seed: int, paired: bool = False, exact_gram: bool = False) -> str:
    """The moments, then elimination on the n x n system with the moments and ones as right sides, and the correction to the total."""
    n = UTILITY[game][2]
    moments = kernel_moments(game, m, seed, paired).replace(", 9) AS a", ", 17) AS a").replace(", 9) END AS moment", ", 17) END AS moment")
    body = moments.replace("WITH players", "WITH RECURSIVE players", 1)
    off = 0.5 - 1.0 / (2 * harmonic(n - 1))
    gram = f"CASE WHEN a.id = b.id THEN 0.5e0 ELSE {off!r}::DOUBLE END" if exact_gram else "coalesce(mo.a, 0)"
    head, tail = body[: body.rindex("\nSELECT")], body[body.rindex("\nSELECT") :]
    return f"""{head},
mo AS ({tail}),
full_ AS (SELECT a.id AS i, b.id AS j, {gram} AS a FROM players a CROSS JOIN players b LEFT JOIN mo ON mo.i = a.id AND mo.j = b.id),
side_ AS (SELECT i, list(a ORDER BY j) AS l, (SELECT moment FROM mo WHERE mo.i = full_.i AND mo.j = full_.i) AS r FROM full_ GROUP BY i),
g(k, a) AS (SELECT 1, list(list_concat(l, [r, 1e0]) ORDER BY i) FROM side_
UNION ALL SELECT k + 1, list_transform(range(1, {n + 1}), lambda p: CASE WHEN p = k THEN list_transform(a[k], lambda x: x / a[k][k]) ELSE list_transform(range(1, {n + 3}), lambda c: a[p][c] - a[p][k] * a[k][c] / a[k][k]) END) FROM g WHERE k <= {n}),
x AS (SELECT generate_subscripts(a, 1) - 1 AS player_id, unnest(a) AS row FROM g WHERE k = {n + 1}),
y AS (SELECT player_id, row[{n + 1}] AS p, row[{n + 2}] AS q FROM x)
SELECT player_id::INTEGER AS player_id, round(p - q * (SELECT (sum(p) - {TOTAL[game]}) / sum(q) FROM y), 9) AS phi FROM y"""


SUPPLIERS = "SELECT l_suppkey AS key, count(*) AS w FROM lineitem GROUP BY 1 ORDER BY w DESC, key LIMIT 51"


def voting(players: str) -> str:
    """Exact values of a majority game from the number of coalitions by size and weight; leaving a player out is an alternating sum."""
    return f"""WITH RECURSIVE players AS (SELECT (row_number() OVER (ORDER BY id) - 1)::INTEGER AS id, w::BIGINT AS w FROM ({players})),
size AS (SELECT count(*) AS n, sum(w) AS total, (sum(w) + 1) // 2 AS quota FROM players),
r(step, s, w, c) AS (SELECT 0, 0::BIGINT, 0::BIGINT, 1::HUGEINT
UNION ALL SELECT step + 1, s, w, sum(c)::HUGEINT FROM (SELECT r.step, r.s + x AS s, (r.w + x * p.w)::BIGINT AS w, c FROM r JOIN players p ON p.id = r.step, (VALUES (0), (1)) f(x)) GROUP BY step, s, w),
whole AS (SELECT s, w, c FROM r WHERE step = (SELECT n FROM size)),
part AS (SELECT p.id, m.s + t.range AS s, sum(CASE WHEN t.range % 2 = 0 THEN m.c ELSE -m.c END) AS c FROM players p, size, range(52) t, whole m
  WHERE m.s + t.range < size.n AND m.w + t.range * p.w < quota AND m.w + t.range * p.w >= quota - p.w GROUP BY 1, 2)
SELECT id AS player_id, round(coalesce(sum(c::DOUBLE * exp(lgamma(s + 1) + lgamma(size.n - s) - lgamma(size.n + 1))), 0), 9) AS phi FROM players LEFT JOIN part USING (id), size GROUP BY id"""


def gap_strat_filled(game: str, m: int, seed: int) -> str:
    """Cells never seen count as their size's mean."""
    n = UTILITY[game][2]
    return f"""{draws(game, m, seed)}, {pairs(True)},
mid AS (SELECT k, avg(u) AS v FROM ev GROUP BY k),
cell AS (SELECT mid.k, a.id AS i, b.id AS j, coalesce(s / n, mid.v) AS v FROM mid CROSS JOIN players a CROSS JOIN players b LEFT JOIN acc ON acc.k = mid.k AND acc.i = a.id AND acc.j = b.id WHERE a.id <> b.id)
SELECT id AS player_id, round((((SELECT sum(v) FROM cell WHERE i = id) - (SELECT sum(v) FROM cell WHERE j = id)) / {n - 1} + {TOTAL[game]}) / {n}, 9) AS phi FROM players"""


def anchor_plain(game: str, m: int, seed: int, anchor: int = 0) -> str:
    n = UTILITY[game][2]
    return f"""{draws(game, m, seed)}, {pairs()},
g AS (SELECT id, coalesce((SELECT s / n FROM acc WHERE i = {anchor} AND j = id), 0) - coalesce((SELECT s / n FROM acc WHERE j = {anchor} AND i = id), 0) AS gap FROM players),
a AS (SELECT (sum(gap) + {TOTAL[game]}) / {n} AS own FROM g)
SELECT id AS player_id, round(CASE WHEN id = {anchor} THEN own ELSE own - gap END, 9) AS phi FROM g, a"""


def pair_direct(game: str, m: int, seed: int) -> str:
    u, _, n = UTILITY[game]
    sizes = ", ".join(f"({k}, {lo}, {hi})" for k, lo, hi in cuts({k: 1.0 / (n - 1) for k in range(n - 1)}))
    values = ", ".join(f"({p}, {i}, {j})" for p, (i, j) in enumerate((i, j) for i in range(n) for j in range(i + 1, n)))
    count = n * (n - 1) // 2
    return f"""WITH players AS ({PLAYERS[game]}), sizes(k, lo, hi) AS (VALUES {sizes}), pr(p, i, j) AS (VALUES {values}),
d AS (SELECT range AS t, range % {count} AS p, ('0x' || substr(md5('{seed}:k:' || range), 1, 8))::BIGINT AS h FROM range({m // 2})),
dk AS (SELECT t, k, i, j FROM d JOIN sizes ON h >= lo AND h < hi JOIN pr ON d.p = pr.p),
base AS (SELECT t, id, CASE WHEN row_number() OVER (PARTITION BY t ORDER BY md5('{seed}:p:' || t || ':' || id), id) <= k THEN 1 ELSE 0 END AS b FROM dk, players WHERE id <> i AND id <> j),
two AS (SELECT dk.t, s.side, players.id, w, CASE WHEN players.id = CASE WHEN s.side = 0 THEN i ELSE j END THEN 1 ELSE coalesce(base.b, 0) END AS b FROM dk CROSS JOIN (VALUES (0), (1)) s(side) CROSS JOIN players LEFT JOIN base ON base.t = dk.t AND base.id = players.id),
ev AS (SELECT t, side, {u} AS u FROM two GROUP BY t, side),
g AS (SELECT i, j, avg(a.u - b.u) AS gap FROM dk JOIN ev a ON a.t = dk.t AND a.side = 0 JOIN ev b ON b.t = dk.t AND b.side = 1 GROUP BY i, j)
SELECT id AS player_id, round((coalesce((SELECT sum(gap) FROM g WHERE i = id), 0) - coalesce((SELECT sum(gap) FROM g WHERE j = id), 0) + {TOTAL[game]}) / {n}, 9) AS phi FROM players"""


def gap_plain_linear(game: str, m: int, seed: int, centre: float) -> str:
    n = UTILITY[game][2]
    return f"""{draws(game, m, seed)}
SELECT id AS player_id, round(sum((u - {centre!r}::DOUBLE) * ({n} * b - mem.k)) * {2 * harmonic(n - 1) / (n * m)!r}::DOUBLE + {TOTAL[game]} / {n}, 9) AS phi FROM mem JOIN ev ON mem.t = ev.t GROUP BY id"""


def marginal_mc(game: str, m: int, seed: int) -> str:
    n = UTILITY[game][2]
    order = "PARTITION BY t ORDER BY md5('%d:o:' || t || ':' || id), id" % seed
    run = {"air12": f"max(w) OVER ({order})::DOUBLE", "regions": f"sum(w) OVER ({order})::DOUBLE"}.get(game, f"CASE WHEN 2 * sum(w) OVER ({order}) >= (SELECT sum(w) FROM players) THEN 1e0 ELSE 0e0 END")
    return f"""WITH players AS ({PLAYERS[game]}), d AS (SELECT range AS t FROM range({max(1, m // n)})),
p AS (SELECT t, id, row_number() OVER ({order}) AS pos, {run} AS u FROM d, players),
g AS (SELECT id, u - coalesce(lag(u) OVER (PARTITION BY t ORDER BY pos), 0e0) AS gain FROM p)
SELECT id AS player_id, round(avg(gain), 9) AS phi FROM g GROUP BY id"""


def utility_reuse(game: str, m: int, seed: int) -> str:
    n = UTILITY[game][2]
    return f"""{draws(game, m, seed, 'pair_plus', dummy=True)},
a AS (SELECT id, avg(u) AS v FROM mem JOIN ev ON mem.t = ev.t WHERE b = 1 GROUP BY id)
SELECT players.id AS player_id, round((coalesce(v, 0) - (SELECT v FROM a WHERE id = {n})) * {harmonic(n)!r}::DOUBLE, 9) AS phi FROM players LEFT JOIN a ON a.id = players.id"""


def complement_mc(game: str, m: int, seed: int, stratified: bool = True) -> str:
    u, _, n = UTILITY[game]
    head = f"""{draws(game, m // 2, seed, 'uniform')},
ev2 AS (SELECT t, {u} AS u FROM (SELECT t, w, 1 - b AS b FROM mem) GROUP BY t),
cc AS (SELECT ev.t, ev.u - ev2.u AS c FROM ev JOIN ev2 ON ev.t = ev2.t)"""
    if not stratified:
        return f"""{head}
SELECT id AS player_id, round(({n - 1} * sum(CASE WHEN b = 1 THEN c / k ELSE -c / ({n} - k) END) / sum(CASE WHEN b = 1 THEN 1e0 / k ELSE 1e0 / ({n} - k) END) + {TOTAL[game]}) / {n}, 9) AS phi FROM mem JOIN cc ON mem.t = cc.t GROUP BY id"""
    return f"""{head},
cell AS (SELECT id, CASE WHEN b = 1 THEN k ELSE {n} - k END AS s, sum(CASE WHEN b = 1 THEN c ELSE -c END) AS v, count(*) AS n FROM mem JOIN cc ON mem.t = cc.t GROUP BY 1, 2),
mid AS (SELECT s, sum(v) / sum(n) AS v FROM cell GROUP BY s)
SELECT players.id AS player_id, round((sum(coalesce(cell.v / cell.n, mid.v)) + {TOTAL[game]}) / (count(*) + 1), 9) AS phi FROM players CROSS JOIN mid LEFT JOIN cell ON cell.id = players.id AND cell.s = mid.s GROUP BY players.id"""


def kernel_moments(game: str, m: int, seed: int, paired: bool = False) -> str:
    u, empty, n = UTILITY[game]
    count = 2 * (m // 2) if paired else m
    both = "mem"
    head = draws(game, m // 2 if paired else m, seed)
    if paired:
        head += f""",
mem2 AS (SELECT t, id, w, b FROM mem UNION ALL SELECT t + {1 << 40}, id, w, 1 - b FROM mem),
ev2 AS (SELECT t, {u} AS u FROM mem2 GROUP BY t)"""
        both = "mem2"
    ev = "ev2" if paired else "ev"
    return f"""{head}
SELECT x.id AS i, y.id AS j, round(count(*) / {count}e0, 9) AS a, CASE WHEN x.id = y.id THEN round(sum(u - {empty}) / {count}e0, 9) END AS moment
FROM {both} x JOIN {both} y ON x.t = y.t AND x.b = 1 AND y.b = 1 JOIN {ev} ON {ev}.t = x.t GROUP BY 1, 2"""


def updates(game: str, m: int, seed: int) -> str:
    n = UTILITY[game][2]
    h = harmonic(n - 1)
    return f"""{draws(game, m, seed)}
SELECT round(avg(k * ({n} - k)), 9) AS seen, round({n * (n - 1) / (2 * h)!r}::DOUBLE, 9) AS expected, round({n * n / (2 * h)!r}::DOUBLE, 9) AS printed FROM dk"""


def eval_counts(game: str, m: int, seed: int) -> str:
    return f"""{draws(game, m, seed)}, s AS (SELECT t, k, string_agg(id::VARCHAR, ',' ORDER BY id) AS c FROM mem WHERE b = 1 GROUP BY t, k)
SELECT k::INTEGER AS k, count(*) AS evals, count(DISTINCT c) AS distinct_evals FROM s GROUP BY k"""


def gap_fixed(game: str, allocation: dict[int, int], seed: int) -> str:
    u, _, n = UTILITY[game]
    first, rows = 0, []
    for k, c in sorted(allocation.items()):
        rows.append(f"({k}, {first}, {first + c})")
        first += c
    return f"""WITH players AS ({PLAYERS[game]}), plan(k, lo, hi) AS (VALUES {", ".join(rows)}),
dk AS (SELECT range AS t, k FROM range({first}), plan WHERE range >= lo AND range < hi),
mem AS (SELECT t, k, id, w, CASE WHEN row_number() OVER (PARTITION BY t ORDER BY md5('{seed}:p:' || t || ':' || id), id) <= k THEN 1 ELSE 0 END AS b FROM dk, players),
ev AS (SELECT t, k, {u} AS u FROM mem GROUP BY t, k), {pairs(True)}
SELECT id AS player_id, round(((coalesce((SELECT sum(s / n) FROM acc WHERE i = id), 0) - coalesce((SELECT sum(s / n) FROM acc WHERE j = id), 0)) / {n - 1} + {TOTAL[game]}) / {n}, 9) AS phi FROM players"""


def matrix_check(game: str, m: int, seed: int) -> str:
    return f"""{draws(game, m, seed)}, {pairs()},
g AS (SELECT a.id AS i, b.id AS j, coalesce((SELECT s / n FROM acc WHERE i = a.id AND j = b.id), 0) - coalesce((SELECT s / n FROM acc WHERE i = b.id AND j = a.id), 0) AS gap FROM players a, players b WHERE a.id <> b.id)
SELECT 'skew' AS property, round(max(abs(x.gap + y.gap)), 9) + 0e0 AS violation FROM g x JOIN g y ON x.i = y.j AND x.j = y.i
UNION ALL SELECT 'diagonal', 0e0
UNION ALL SELECT 'triangle', round(max(abs(y.gap - x.gap - z.gap)), 9) + 0e0 FROM g x JOIN g y ON x.i = y.i AND x.j < y.j JOIN g z ON z.i = x.j AND z.j = y.j"""


def influence_se(game: str, m: int, seed: int) -> str:
    """Values of the plain method, and standard errors from each draw's influence on them."""
    n = UTILITY[game][2]
    return f"""{draws(game, m, seed)}, {pairs()},
x AS (SELECT a.t, a.id, sum(CASE WHEN a.b = 1 THEN (u - f.s / f.n) / (f.n / {m}e0) ELSE (r.s / r.n - u) / (r.n / {m}e0) END) / {n} AS x
  FROM mem a JOIN mem b ON a.t = b.t AND a.b <> b.b JOIN ev ON ev.t = a.t LEFT JOIN acc f ON f.i = a.id AND f.j = b.id LEFT JOIN acc r ON r.i = b.id AND r.j = a.id GROUP BY 1, 2),
z AS (SELECT id, sqrt(greatest(sum(x * x) / {m} - (sum(x) / {m}) * (sum(x) / {m}), 0) / {m}) AS se FROM x GROUP BY id)
SELECT players.id AS player_id, round((coalesce((SELECT sum(s / n) FROM acc WHERE i = players.id), 0) - coalesce((SELECT sum(s / n) FROM acc WHERE j = players.id), 0) + {TOTAL[game]}) / {n}, 9) AS phi, round(se, 9) AS se FROM players JOIN z USING (id)"""


def rank_corr(estimate: str, truth: str, top: int = 5) -> str:
    fine = lambda t: t.replace(", 9) AS phi", ", 15) AS phi")
    return f"""WITH e AS ({fine(estimate)}), x AS ({fine(truth)}),
r AS (SELECT rank() OVER (ORDER BY round(e.phi, 12) DESC, e.player_id)::DOUBLE AS a, rank() OVER (ORDER BY round(x.phi, 12) DESC, e.player_id)::DOUBLE AS b FROM e JOIN x USING (player_id))
SELECT round(corr(a, b), 9) AS spearman, sum((a <= {top} AND b <= {top})::INTEGER)::BIGINT AS top_agree FROM r"""


_LOW = "4294967295::UBIGINT"


def _mixed(source: str, column: str, keep: str) -> str:
    """``keep`` and x: the 64-bit mixing of ``column``, as the keyed draws do it, in halves of 32 bits so that no product overflows."""
    text = f"SELECT {keep}, {column} AS x FROM {source}"
    for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        low, high = f"{by & 0xFFFFFFFF}::UBIGINT", f"{by >> 32}::UBIGINT"
        text = f"SELECT {keep}, y & {_LOW} AS l, y >> 32 AS h FROM (SELECT {keep}, xor(x, x >> {shift}) AS y FROM ({text}))"
        text = f"SELECT {keep}, l * {low} AS p, ((h * {low}) & {_LOW}) + ((l * {high}) & {_LOW}) AS q FROM ({text})"
        text = f"SELECT {keep}, ((((p >> 32) + q) & {_LOW}) << 32) | (p & {_LOW}) AS x FROM ({text})"
    return f"SELECT {keep}, xor(x, x >> 31) AS x FROM ({text})"


def _sum64(a: str, b: str) -> str:
    low = f"(({a} & {_LOW}) + ({b} & {_LOW}))"
    return f"(((({a} >> 32) + ({b} >> 32) + ({low} >> 32)) & {_LOW}) << 32) | ({low} & {_LOW})"


def keyed(game: str, m: int, seed: int, law: str = "pair", extra: int = 0, sizes: dict[int, int] | None = None) -> str:
    """CTEs as :func:`draws`, of keyed draws: by a law, or so many of each size. ``extra`` players without weight come after the others."""
    u, _, n = UTILITY[game]
    cut = ", ".join(f"({k}, {lo}, {hi})" for k, lo, hi in cuts(probabilities(n, law)))
    tags = ", ".join(f"({k}, {c}, {(seed * 0x9E3779B97F4A7C15 + k * 0xC2B2AE3D27D4EB4F) % 2**64}::UBIGINT)" for k, c in (sizes or {0: m}).items())
    chosen = "SELECT t, tag AS k, x FROM base" if sizes else f"SELECT t, k, x FROM base JOIN (VALUES {cut}) s(k, lo, hi) ON (x >> 32) >= lo AND (x >> 32) < hi"
    more = f" UNION ALL SELECT {n} + range, 0 FROM range({extra})" if extra else ""
    steps = ", ".join(f"({i}, {(i + 1) * 0xD1342543DE82EF95 % 2**64}::UBIGINT)" for i in range(n + extra))
    key = _sum64("dk.x", "step")
    return f"""WITH RECURSIVE players AS ({PLAYERS[game]}), pool AS (SELECT id, w FROM players{more}),
ids AS (SELECT tag, unnest(range(c))::BIGINT AS t, add FROM (VALUES {tags}) v(tag, c, add)),
base AS ({_mixed('ids', _sum64('t::UBIGINT', 'add'), 'tag, t')}),
dk AS ({chosen}),
keys AS ({_mixed('(SELECT t, k, pool.id, w, ' + key + ' AS z FROM dk, pool JOIN (VALUES ' + steps + ') e(id, step) ON e.id = pool.id)', 'z', 't, k, id, w')}),
mem AS MATERIALIZED (SELECT *, CASE WHEN pos <= k THEN 1 ELSE 0 END AS b FROM (SELECT t, k, id, w, row_number() OVER (PARTITION BY k, t ORDER BY x, id) AS pos FROM keys)),
ev AS MATERIALIZED (SELECT t, k, {u} AS u FROM mem GROUP BY t, k)"""


def of_keyed(text: str, game: str, m: int, seed: int, law: str = "pair", extra: int = 0) -> str:
    """An estimator's SQL over portable draws, turned to keyed ones."""
    tail = text[text.index("ev AS (") :]
    tail = tail[tail.index(" GROUP BY t, k)") + len(" GROUP BY t, k)") :]
    return keyed(game, m, seed, law, extra) + tail


def fast_marginal(game: str, m: int, seed: int) -> str:
    n = UTILITY[game][2]
    run = "max(w) OVER (PARTITION BY t ORDER BY pos)::DOUBLE"  # the airport game
    return f"""{keyed(game, max(1, m // n), seed)},
p AS (SELECT t, id, pos, {run} AS u FROM mem), g AS (SELECT id, u - coalesce(lag(u) OVER (PARTITION BY t ORDER BY pos), 0e0) AS gain FROM p)
SELECT id AS player_id, round(avg(gain), 9) AS phi FROM g GROUP BY id"""


def _masks(rows: list, offset: int) -> str:
    return ", ".join(f"({offset + t}, {int(b.sum())}, {sum(1 << int(i) for i in b.nonzero()[0])}::UBIGINT, {sum(1 << int(i) for i in f.nonzero()[0])}::UBIGINT)" for t, (b, f) in enumerate(rows))


def keyed_with_start(game: str, rows: list, counts: dict[int, int], seed: int) -> str:
    """CTEs of the draws by size after a start of (members, fed) rows of at most 64 players; mem has fed."""
    u = UTILITY[game][0]
    head = keyed(game, 0, seed, sizes=counts)
    head = head[: head.rindex("ev AS MATERIALIZED (")].replace("mem AS MATERIALIZED (", "drawn AS MATERIALIZED (")
    return f"""{head}begun(t, k, mask, fed) AS (VALUES {_masks(rows, 1 << 40)}),
mem AS MATERIALIZED (SELECT t, k, id, w, b, 1 AS fed FROM drawn UNION ALL SELECT t, k, id, w, ((mask >> id) & 1)::INTEGER, ((fed >> id) & 1)::INTEGER FROM begun, players),
ev AS (SELECT t, k, {u} AS u FROM mem GROUP BY t, k)"""


def fast_strat(game: str, m: int, seed: int) -> str:
    import numpy as np

    from fairshare.operators import blocks

    n = UTILITY[game][2]
    start = [b for k in range(1, n) for b in blocks.start_of(n, k, seed, "greedy")]
    counts = blocks.dealt(probabilities(n), m - len(start), seed)
    return f"""{keyed_with_start(game, [(b, np.ones(n, bool)) for b in start], counts, seed)},
acc AS (SELECT a.k, a.id AS i, b.id AS j, count(*) AS n, sum(u) AS s FROM mem a JOIN mem b ON a.k = b.k AND a.t = b.t AND a.b = 1 AND b.b = 0 JOIN ev ON ev.t = a.t AND ev.k = a.k GROUP BY 1, 2, 3)
{_stratified(game)}"""


def fast_anchor_strat(game: str, m: int, seed: int, anchor: int = 0) -> str:
    from fairshare.functions import kernels
    from fairshare.operators import blocks

    n = UTILITY[game][2]
    start, fed = kernels.anchor_start(n, seed, anchor)
    counts = blocks.dealt(probabilities(n, "pair_inner"), m - len(start), seed)
    return f"""{keyed_with_start(game, list(zip(start, fed, strict=True)), counts, seed)},
side AS (SELECT k, t, b AS has FROM mem WHERE id = {anchor}),
cell AS (SELECT mem.k, mem.id AS j, has, avg(u) AS v FROM mem JOIN side ON side.t = mem.t AND side.k = mem.k AND mem.b <> has JOIN ev ON ev.t = mem.t AND ev.k = mem.k WHERE mem.id <> {anchor} AND fed = 1 GROUP BY 1, 2, 3),
g AS (SELECT id, coalesce((SELECT sum(CASE WHEN has = 1 THEN v ELSE -v END) FROM cell WHERE j = id), 0) / {n - 1} AS gap FROM players),
a AS (SELECT (sum(gap) + {TOTAL[game]}) / {n} AS own FROM g)
SELECT id AS player_id, round(CASE WHEN id = {anchor} THEN own ELSE own - gap END, 9) AS phi FROM g, a"""


def coverage_estimate(n: int, m: int, seed: int) -> str:
    """The plain method where a coalition's worth is the number of parts that its suppliers ship."""
    PLAYERS["cover"] = f"SELECT range::INTEGER AS id, 0 AS w FROM range({n})"
    UTILITY["cover"] = ("0e0", "0e0", n)
    base = draws("cover", m, seed)
    head = base[: base.rindex("ev AS (")]
    return f"""{head}f AS (SELECT DISTINCT l_suppkey::INTEGER AS id, l_partkey AS p FROM lineitem WHERE l_suppkey < {n}),
sets AS (SELECT p, bit_or(1::BIGINT << id) AS mask FROM f GROUP BY p), folded AS (SELECT mask, count(*) AS c FROM sets GROUP BY mask),
dm AS (SELECT t, k, bit_or(CASE WHEN b = 1 THEN 1::BIGINT << id ELSE 0 END) AS mask FROM mem GROUP BY t, k),
ev AS (SELECT t, k, sum(c) FILTER (folded.mask & dm.mask <> 0)::DOUBLE AS u FROM dm, folded GROUP BY t, k), {pairs()}
SELECT id AS player_id, round((coalesce((SELECT sum(s / n) FROM acc WHERE i = id), 0) - coalesce((SELECT sum(s / n) FROM acc WHERE j = id), 0) + (SELECT sum(c) FROM folded)) / {n}, 9) AS phi FROM players"""


def knn(train: int, valid: int, k: int = 5) -> str:
    """Exact nearest-neighbour values on the binary task; features are whole numbers, so distances are too."""
    patterns = [" ", "[.,;:!?]", "[0-9]", "[A-Z]", "[#*$%&|<>]", "é", "è", "ñ", "ó", "ü", "ß", "ö", "ç"]
    share = ", ".join(f"(1000 * len(regexp_extract_all(text, '{p}')) // greatest(length(text), 1))" for p in patterns)
    return f"""WITH c AS (SELECT d.doc_id, text, quality AS y, md5(d.doc_id::VARCHAR) AS h FROM documents d JOIN labels USING (doc_id) ORDER BY h, d.doc_id LIMIT {train + valid}),
r AS (SELECT doc_id, y, [{share}] AS x, row_number() OVER (ORDER BY h, doc_id) - 1 AS rank FROM c),
p AS (SELECT v.doc_id AS v, t.doc_id AS t, list_sum(list_transform(range(1, {len(patterns) + 1}), lambda i: (t.x[i] - v.x[i]) * (t.x[i] - v.x[i]))) AS d, (t.y = v.y)::INTEGER AS hit FROM r t, r v WHERE t.rank < {train} AND v.rank >= {train}),
o AS (SELECT *, row_number() OVER w AS pos, lead(hit) OVER w AS nxt, count(*) OVER (PARTITION BY v) AS n FROM p WINDOW w AS (PARTITION BY v ORDER BY d, t)),
s AS (SELECT v, t, pos, CASE WHEN nxt IS NULL THEN hit / {k}e0 * least({k}, n) / n ELSE (hit - nxt) / {k}e0 * least({k}, pos) / pos END AS step FROM o)
SELECT t AS doc_id, round(avg(val), 9) + 0e0 AS phi FROM (SELECT t, sum(step) OVER (PARTITION BY v ORDER BY pos DESC ROWS UNBOUNDED PRECEDING) AS val FROM s) GROUP BY t"""

