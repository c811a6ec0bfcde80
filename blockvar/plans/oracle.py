"""DuckDB texts that recompute samples, intervals and loops from the raw tables.

They never read a layout: positions come from a row number, runs from window counts, and every hash from its
polynomial, so they share nothing with the Spark plans but the constants.
"""

from __future__ import annotations

from blockvar.functions.hashing import PRIME, FourWiseHash, keyed_duck
from blockvar.operators.sampling import MEMBER, ROW, START
from blockvar.sources.catalog import scaled_sql
from blockvar.sources.layout import SEED

FIELDS = {"basic": 1, "refined": 2, "sd": 2, "chernoff": 4}


def poly(seed: int, key: str, slots: str) -> str:
    return FourWiseHash.seeded(seed, 1, PRIME).sql(key, slots)


def laid(view: str, where: str | None, attrs: list[str], natural: bool = False) -> str:
    """CTEs base, n, laid: the view with its flag, its size, and slot and pos of every row."""
    skip = f" AND {attrs[0]} IS NOT NULL" if len(attrs) == 1 else ""
    slot = "row_number() OVER (ORDER BY rec_key) - 1" if natural else poly(SEED, "rec_key", "greatest(1, n // 2)")
    return f"""base AS (SELECT *, coalesce({where or 'TRUE'}, FALSE){skip} AS keep FROM ({scaled_sql(view)})),
n AS (SELECT count(*) AS n FROM base),
slotted AS (SELECT base.*, {slot} AS slot FROM base, n),
laid AS (SELECT *, row_number() OVER (ORDER BY slot, rec_key) - 1 AS pos FROM slotted)"""


def plan(pf: str, b0: int, bound: str, h: int = 1, blocks: int | None = None) -> str:
    """CTE par: n, rounds, a, r, d."""
    return f"""par0 AS (SELECT n, CASE WHEN n > {b0} THEN greatest(1, CAST(ceil(log2(n / {b0})) AS BIGINT)) ELSE 1 END AS rounds FROM n),
par1 AS (SELECT n, rounds, ln({FIELDS[bound]} / (({pf}) / (rounds * {h}))) AS a FROM par0),
par2 AS (SELECT n, rounds, a, {blocks or 'CAST(ceil(4.5 * a) AS BIGINT)'} AS r FROM par1),
par AS (SELECT n, rounds, a, r, 0.5 - sqrt(a / (2 * r)) AS d FROM par2)"""


def draws(b0: int, seeds: str, chunks: int, most_rounds: int = 12) -> str:
    """CTEs blk, loaded: block starts of all rounds that can be reached, and the positions that they load."""
    return f"""rnd AS (SELECT s.seed, i, {b0} * CAST(pow(2, i) AS BIGINT) AS b, n, r FROM par, ({seeds}) s, range({most_rounds}) t(i) WHERE i < rounds AND r * {b0} * (pow(2, i) - 1) < n),
blk AS (SELECT seed, i, b, n, k AS block, {keyed_duck(START, 'seed', 'i', 'k')} % n AS start FROM (SELECT seed, i, b, n, unnest(range(r)) AS k FROM rnd)),
loaded AS (SELECT seed, i, b, block, j, j // b AS chunk, (start + j) % n AS pos FROM (SELECT *, unnest(range(least(n, b * {chunks}))) AS j FROM blk))"""


def drawn(attrs: list[str], redraw: bool = True) -> str:
    """CTEs members, drawn, kept: rows of the blocks after the draws in their runs, and those that fill the block."""
    columns = ", ".join(["rec_key", "keep", *attrs])
    members = f"members AS (SELECT seed, loaded.i, b, block, j, chunk, slot, laid.pos, {columns} FROM loaded JOIN laid ON laid.pos = loaded.pos)"
    if redraw:
        key = keyed_duck(MEMBER, "a.seed", "a.i", "a.block", "a.j")
        picked = f"""ranked AS (SELECT *, row_number() OVER (PARTITION BY seed, i, block, chunk, slot ORDER BY j) - 1 AS nth, count(*) OVER (PARTITION BY seed, i, block, chunk, slot) AS size FROM members),
drawn AS (SELECT a.seed, a.i, a.b, a.block, a.j, a.chunk, {", ".join("x." + c for c in ["rec_key", "keep", *attrs])} FROM ranked a JOIN ranked x
  ON a.seed = x.seed AND a.i = x.i AND a.block = x.block AND a.chunk = x.chunk AND a.slot = x.slot AND x.nth = {key} % a.size)"""
    else:
        picked = f"drawn AS (SELECT seed, i, b, block, j, chunk, {columns} FROM members)"
    return f"""{members},
{picked},
kept AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY seed, i, block ORDER BY j) AS draw_no FROM drawn WHERE keep) WHERE draw_no <= b)"""


def medians(attrs: list[str]) -> str:
    """CTEs mom, med: moments of blocks, and per seed, round and attribute the medians and the rows visited."""
    each = ", ".join(f"avg({a}) AS m_{k}, var_samp({a}) AS v_{k}" for k, a in enumerate(attrs))
    one = " UNION ALL ".join(f"SELECT seed, i, b, '{a}' AS attr, median(v_{k}) AS med, median(m_{k}) AS mean, CAST(sum(visited) AS BIGINT) AS seen FROM mom GROUP BY seed, i, b" for k, a in enumerate(attrs))
    return f"""share AS (SELECT seed AS s, count(*) FILTER (keep) / count(*) AS theta FROM drawn WHERE i = 0 AND chunk = 0 GROUP BY seed),
need AS (SELECT seed, i, b, block, max(chunk) + 1 AS m, theta, CASE WHEN theta = 1 THEN 1 ELSE ceil((1 + 4 / sqrt(b)) / theta) END AS c FROM kept JOIN share ON s = seed GROUP BY seed, i, b, block, theta),
first_read AS (SELECT *, CASE WHEN i = 0 AND m = 1 THEN 1 WHEN i = 0 THEN greatest(2, c) ELSE c END AS f FROM need),
loads AS (SELECT seed AS s, i AS round, block AS k, least((SELECT n FROM n), b * CASE WHEN m <= f THEN f ELSE f * pow(2, ceil(log2(m / f))) END) AS rows_read FROM first_read),
mom AS (SELECT seed, i, b, block, CAST(any_value(rows_read) AS BIGINT) AS visited, {each} FROM kept JOIN loads ON s = seed AND round = i AND k = block GROUP BY seed, i, b, block),
med AS ({one})"""


def ends(bound: str) -> str:
    """CTE ends: med with lower and upper and the rows visited before each round."""
    g = "((b - 3.0) / (b - 1))"

    def roots(c: str) -> tuple[str, str]:
        middle, inner, scale = f"(2 * b * d * med + {c})", f"({c} * {c} + 4 * b * d * med * ({c} - {g} * med))", f"(2 * (b * d + {g}))"
        low, high = (f"least(0.25, greatest(0.0, ({middle} {s} sqrt(greatest(0.0, {inner}))) / {scale}))" for s in "-+")
        return low, high

    spread = "sqrt(kk * kk + 4 * kk * mean * (1 - mean) + 2 * kk / (3 * b) + 2 * kk * kk / (3 * b))"
    low1, high1 = roots("1.0")
    low, high = roots("c")
    if bound == "basic":
        cs, low, high = "1.0 AS c", low1, high1
    else:
        cs = f"least(1.0, pow(greatest(least(1.0, greatest(0.0, (2 * mean + kk + {spread}) / (2 * (1 + kk)))), 1 - least(1.0, greatest(0.0, (2 * mean + kk - {spread}) / (2 * (1 + kk))))), 2)) AS c"
        bad = f"c * c + 4 * b * d * med * (c - {g} * med) < 0"
        low, high = f"CASE WHEN {bad} THEN {low1} ELSE {low} END", f"CASE WHEN {bad} THEN {high1} ELSE {high} END"
    return f"""fac AS (SELECT *, {cs} FROM (SELECT med.*, par.n, par.r, par.d, sqrt(3.0) / (med.b * sqrt(par.d)) AS kk FROM med, par)),
ends AS (SELECT *, coalesce(sum(seen) OVER (PARTITION BY seed, attr ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before, {low} AS lower, {high} AS upper FROM fac)"""


def sampled(view: str, attrs: list[str], where: str | None = None, pf: str = "0.05", b0: int = 64, bound: str = "basic", seeds: str = "SELECT 0 AS seed", chunks: int = 1, redraw: bool = True, natural: bool = False, h: int = 1, blocks: int | None = None, most_rounds: int = 12) -> str:
    """``WITH`` and all CTEs up to ``ends``."""
    parts = [laid(view, where, attrs, natural), plan(pf, b0, bound, h, blocks), draws(b0, seeds, chunks, most_rounds), drawn(attrs, redraw), medians(attrs), ends(bound)]
    return "WITH " + ",\n".join(parts)


def stops(eps: str, group: str = "seed, attr") -> str:
    """CTEs that follow a single attribute's loop: rounds that run, and the one that stops."""
    return f"""ran AS (SELECT *, upper - lower <= 2 * {eps} AS stop, min(CASE WHEN upper - lower <= 2 * {eps} THEN i END) OVER (PARTITION BY {group}) AS first_stop FROM ends WHERE before < n),
loop AS (SELECT * FROM ran WHERE first_stop IS NULL OR i <= first_stop)"""


def trace(view: str, attr: str, eps: float, **options) -> str:
    return f"""{sampled(view, [attr], **options)},
{stops(str(eps))}
SELECT CAST(i AS INT) AS round, attr, b AS block_rows, CAST(r AS INT) AS blocks, round(med, 6) AS median, round(lower, 6) AS lower, round(upper, 6) AS upper, CAST(before + seen AS BIGINT) AS rows_visited, stop FROM loop"""


def result(view: str, attr: str, eps: float, **options) -> str:
    """The row that the loop returns: the stopping round's interval, or the exact variance."""
    return f"""{sampled(view, [attr], **options)},
{stops(str(eps))},
final AS (SELECT * FROM loop ORDER BY i DESC LIMIT 1),
truth AS (SELECT var_pop({attr}) AS v FROM base WHERE keep)
SELECT attr, round(CASE WHEN stop THEN (lower + upper) / 2 ELSE v END, 6) AS estimate, round(CASE WHEN stop THEN lower ELSE v END, 6) AS lower, round(CASE WHEN stop THEN upper ELSE v END, 6) AS upper,
  CAST(i + 1 AS INT) AS rounds, b AS block_rows, CAST(r AS INT) AS blocks, CAST(before + seen + CASE WHEN stop THEN 0 ELSE n END AS BIGINT) AS rows_visited, n AS rows_total, round(med, 6) AS median,
  CASE WHEN stop THEN 'interval' ELSE 'exact' END AS status FROM final, truth"""


def topk_rounds(k: int, eps: float, rounds: int) -> str:
    """CTEs of the candidate loop, round by round: c{i} are candidates, e{i} their intervals, s{i} whether round i stops."""
    parts = ["c0 AS (SELECT DISTINCT attr FROM ends)"]
    for i in range(rounds):
        alive = " AND ".join(f"NOT (SELECT coalesce(bool_or(stop), FALSE) FROM s{j})" for j in range(i)) or "TRUE"
        parts += [
            f"e{i} AS (SELECT ends.* FROM ends JOIN c{i} USING (attr) WHERE i = {i} AND before < n AND {alive})",
            f"b{i} AS (SELECT * FROM e{i} ORDER BY upper DESC, attr LIMIT {k})",
            f"s{i} AS (SELECT coalesce(bool_and(upper - lower <= 2 * {eps}), FALSE) AS stop FROM b{i})",
            f"c{i + 1} AS (SELECT attr FROM e{i} WHERE upper >= (SELECT min(lower) FROM (SELECT lower FROM e{i} ORDER BY lower DESC LIMIT {k})))",
        ]
    return ",\n".join(parts)


def topk_trace(view: str, attrs: list[str], k: int, eps: float, rounds: int, **options) -> str:
    rows = " UNION ALL ".join(f"SELECT e{i}.*, (SELECT stop FROM s{i}) AS stop, attr NOT IN (SELECT attr FROM c{i + 1}) AS pruned FROM e{i}" for i in range(rounds))
    return f"""{sampled(view, attrs, h=len(attrs), most_rounds=rounds, **options)},
{topk_rounds(k, eps, rounds)}
SELECT CAST(i AS INT) AS round, attr, b AS block_rows, CAST(r AS INT) AS blocks, round(med, 6) AS median, round(lower, 6) AS lower, round(upper, 6) AS upper, CAST(before + seen AS BIGINT) AS rows_visited, stop, pruned FROM ({rows})"""


def topk_result(view: str, attrs: list[str], k: int, eps: float, rounds: int, **options) -> str:
    """Chosen by intervals if a round stops; otherwise exact among the candidates of the last round."""
    every = " UNION ALL ".join(f"SELECT b{i}.*, (SELECT stop FROM s{i}) AS stop FROM b{i}" for i in range(rounds))
    last = " UNION ALL ".join(f"SELECT {i} AS after_round, attr FROM c{i + 1}" for i in range(rounds))
    seen = " UNION ALL ".join(f"SELECT e{i}.* FROM e{i}" for i in range(rounds))
    truth = " UNION ALL ".join(f"SELECT '{a}' AS attr, var_pop({a}) AS v FROM base WHERE keep" for a in attrs)
    return f"""{sampled(view, attrs, h=len(attrs), most_rounds=rounds, **options)},
{topk_rounds(k, eps, rounds)},
hit AS (SELECT * FROM ({every}) WHERE stop),
runs AS (SELECT * FROM ({seen})),
final AS (SELECT * FROM runs WHERE i = (SELECT max(i) FROM runs)),
truth AS ({truth}),
a AS (SELECT row_number() OVER (ORDER BY lower DESC, attr) AS rank, attr, (lower + upper) / 2 AS estimate, lower, upper, i, b, r, before + seen AS vis, n, med, 'interval' AS status FROM hit),
x AS (SELECT row_number() OVER (ORDER BY v DESC, attr) AS rank, attr, v AS estimate, v AS lower, v AS upper, i, b, r, before + seen + n AS vis, n, med, 'exact' AS status FROM final JOIN truth USING (attr)
  WHERE attr IN (SELECT attr FROM ({last}) WHERE after_round = final.i) AND NOT EXISTS (SELECT 1 FROM hit) ORDER BY v DESC, attr LIMIT {k})
SELECT CAST(rank AS INT) AS rank, attr, round(estimate, 6) AS estimate, round(lower, 6) AS lower, round(upper, 6) AS upper, CAST(i + 1 AS INT) AS rounds, b AS block_rows, CAST(r AS INT) AS blocks, CAST(vis AS BIGINT) AS rows_visited, n AS rows_total, round(med, 6) AS median, status FROM (SELECT * FROM a UNION ALL SELECT * FROM x)"""


def uniform(view: str, attrs: list[str], where: str | None, m0: int, bound: str, pf: str, h: int = 1, oversample: float = 1.0, most_rounds: int = 12, seed: int = 0) -> str:
    """CTEs up to ``ends`` for rivals on independent rows. ``oversample`` covers the predicate."""
    each = " UNION ALL ".join(f"SELECT i, m, '{a}' AS attr, count({a}) AS c, sum({a}) AS sx, sum({a} * {a}) AS sy, var_samp({a}) AS v, max(j) + 1 AS seen FROM got WHERE nth <= m GROUP BY i, m" for a in attrs)
    if bound == "sd":
        low, high = "least(0.25, pow(greatest(0.0, sqrt(v) - sqrt(2 * a / (c - 1))), 2))", "least(0.25, pow(sqrt(v) + sqrt(2 * a / (c - 1)), 2))"
    else:
        down = lambda s: f"least(1.0, greatest(0.0, (pow(sqrt({s} + 2 * a / 9) - sqrt(a / 2), 2) - a / 18) / c))"
        up = lambda s: f"least(1.0, greatest(0.0, pow(sqrt({s} + a / 2) + sqrt(a / 2), 2) / c))"
        low, high = f"least(0.25, greatest(0.0, {down('sy')} - pow({up('sx')}, 2)))", f"least(0.25, greatest(0.0, {up('sy')} - pow({down('sx')}, 2)))"
    return f"""WITH {laid(view, where, attrs)},
{plan(pf, m0, bound, h)},
rnd AS (SELECT i, {m0} * CAST(pow(2, i) AS BIGINT) AS m, n FROM par, range({most_rounds}) t(i) WHERE i < rounds AND {m0} * (pow(2, i) - 1) < n),
want AS (SELECT i, m, j, {keyed_duck(ROW, str(seed), 'i', 'j')} % n AS pos FROM (SELECT i, m, n, unnest(range(CAST(m * {oversample} AS BIGINT) + 64)) AS j FROM rnd)),
got AS (SELECT *, row_number() OVER (PARTITION BY i ORDER BY j) AS nth FROM want JOIN laid USING (pos) WHERE keep),
sums AS ({each}),
ends AS (SELECT i, m AS b, 1 AS r, attr, v AS med, n, sx, sy, c, 0 AS seed, seen, coalesce(sum(seen) OVER (PARTITION BY attr ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before, {low} AS lower, {high} AS upper FROM sums, par)"""
