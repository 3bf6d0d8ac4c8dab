"""SQL that another engine checks selections by: costs of whole stored sets, worked out from their definition.

Nothing here is shared with the selectors. Every set of grains is a mask; what
all queries cost on it is the sum, over queries, of the fewest rows of its
members that cover them. Rounds, optima and bounds are read off that table.
"""

from __future__ import annotations


def masks_text(sizes: str, covers: str, workload: str | None = None, cost: str = "rows") -> str:
    """Common table expressions: sz, cv, num (grain, rows, cost, bit; the base has bit -1), tm (mask, time, extra)."""
    more = f"wl AS MATERIALIZED ({workload}), " if workload else ""
    weight = "coalesce((SELECT any_value(weight) FROM wl WHERE wl.grain = c.w), 0)" if workload else "1"
    return (
        f"sz AS MATERIALIZED ({sizes}), cv AS MATERIALIZED ({covers}), {more}"
        "finest AS MATERIALIZED (SELECT v AS grain FROM cv GROUP BY v ORDER BY count(*) DESC LIMIT 1), "
        f"num AS MATERIALIZED (SELECT grain, rows, CAST({cost} AS DOUBLE) AS cost, CASE WHEN grain IN (SELECT grain FROM finest) THEN -1 "
        "ELSE CAST(row_number() OVER (ORDER BY grain IN (SELECT grain FROM finest), grain) AS INTEGER) - 1 END AS bit FROM sz), "
        "mk AS MATERIALIZED (SELECT unnest(range(CAST((SELECT 1::BIGINT << CAST(count(*) - 1 AS INTEGER) FROM sz) AS BIGINT))) AS mask), "
        "tm AS MATERIALIZED (SELECT c.mask, "
        f"CAST(sum({weight} * c.least_cost) AS DOUBLE) AS time, any_value(x.extra) AS extra FROM "
        "(SELECT mk.mask, cv.w, min(n.cost) AS least_cost FROM mk JOIN num n ON n.bit = -1 OR (mk.mask >> greatest(n.bit, 0)) & 1 = 1 JOIN cv ON cv.v = n.grain GROUP BY mk.mask, cv.w) c "
        "JOIN (SELECT mk.mask, CAST(coalesce(sum(n.rows), 0) AS DOUBLE) AS extra FROM mk LEFT JOIN num n ON n.bit >= 0 AND (mk.mask >> greatest(n.bit, 0)) & 1 = 1 GROUP BY mk.mask) x ON x.mask = c.mask GROUP BY c.mask)"
    )


def rounds_text(name: str, k: int | str, budget: str | None = None, policy: str = "skip") -> str:
    """A recursive table of rounds (step, mask, grain, gain, time, space) on the tables of ``masks_text``.

    Without a budget the largest gain is next. With one it is the largest gain
    per row: of what fits (``skip``), of all until it doesn't fit (``stop``),
    or of all until the budget is crossed (``overshoot``).
    """
    key = "r.time - t.time DESC" if budget is None else "(r.time - t.time) / n.rows DESC"
    fits = f"AND t.extra <= {budget}" if budget and policy == "skip" else ""
    gains = "AND r.time - t.time > 1e-6" if budget else ""  # differences of sums
    going = f"AND r.space - r.base_rows < {budget}" if budget else ""
    after = f"AND space - base_rows <= {budget}" if budget and policy == "stop" else ""
    return (
        f"{name} AS (SELECT 0 AS step, CAST(0 AS BIGINT) AS mask, num.grain, CAST(NULL AS DOUBLE) AS gain, tm.time, CAST(num.rows AS DOUBLE) AS space, CAST(num.rows AS DOUBLE) AS base_rows "
        "FROM num JOIN tm ON tm.mask = 0 WHERE num.bit = -1 UNION ALL "
        "SELECT step, mask, grain, gain, time, space, base_rows FROM (SELECT r.step + 1 AS step, t.mask, n.grain, r.time - t.time AS gain, t.time, r.space + n.rows AS space, r.base_rows, "
        f"row_number() OVER (ORDER BY {key}, n.rows, n.grain) AS place FROM {name} r JOIN num n ON n.bit >= 0 AND (r.mask >> greatest(n.bit, 0)) & 1 = 0 "
        f"JOIN tm t ON t.mask = (r.mask | (1::BIGINT << greatest(n.bit, 0))) WHERE r.step < {k} {fits} {gains} {going}) q WHERE place = 1 {after})"
    )


def greedy_text(sizes: str, covers: str, k: int, workload: str | None = None, budget: str | None = None, policy: str = "skip", cost: str = "rows") -> str:
    """The curve of a greedy run. ``budget`` may read sz."""
    return (
        f"WITH RECURSIVE {masks_text(sizes, covers, workload, cost)}, bd AS MATERIALIZED (SELECT CAST({budget or 0} AS DOUBLE) AS b), "
        f"{rounds_text('rn', k, '(SELECT b FROM bd)' if budget else None, policy)} "
        "SELECT CAST(step AS INTEGER) AS step, grain, gain, time AS total_time, time / (SELECT CAST(count(*) AS DOUBLE) FROM sz) AS avg_time, space AS total_space FROM rn"
    )


def names_of(mask: str) -> str:
    """The sorted names of a mask's grains."""
    return f"(SELECT coalesce(string_agg(nn.grain, ';' ORDER BY nn.grain), '') FROM num nn WHERE nn.bit >= 0 AND ({mask} >> greatest(nn.bit, 0)) & 1 = 1)"


def cube_rounds_text(sizes: str, k: int) -> str:
    """Rounds on a hypercube's masks (grain is the mask): the answer costs are a list, one place a mask."""
    saved = "list_sum(list_transform(r.costs, lambda c, i: CASE WHEN ((i - 1) & v.grain) = i - 1 THEN greatest(c - v.rows, 0) ELSE 0 END))"
    lower = "list_transform(costs, lambda c, i: CASE WHEN ((i - 1) & grain) = i - 1 THEN least(c, rows) ELSE c END)"
    return (
        f"WITH RECURSIVE sz AS MATERIALIZED (SELECT grain, CAST(rows AS DOUBLE) AS rows FROM ({sizes}) s), top AS MATERIALIZED (SELECT grain, rows FROM sz ORDER BY grain DESC LIMIT 1), "
        "rn AS (SELECT 0 AS step, grain, CAST(NULL AS DOUBLE) AS gain, rows, list_transform(range(grain + 1), lambda x: top.rows) AS costs, [grain] AS taken FROM top UNION ALL "
        f"SELECT step, grain, gain, rows, {lower} AS costs, list_append(taken, grain) AS taken FROM (SELECT r.step + 1 AS step, v.grain, {saved} AS gain, v.rows, r.costs, r.taken, "
        f"row_number() OVER (ORDER BY {saved} DESC, v.rows, v.grain) AS place FROM rn r JOIN sz v ON NOT list_contains(r.taken, v.grain) WHERE r.step < {k}) q WHERE place = 1) "
        "SELECT CAST(step AS INTEGER) AS step, grain, gain, CAST(rows AS BIGINT) AS rows FROM rn"
    )


def pair_text(sizes: str, covers: str) -> str:
    """The curve of two rounds on an order that is too large for masks: the second gain is worked out beside the first pick."""
    return (
        f"WITH sz AS MATERIALIZED ({sizes}), cv AS MATERIALIZED ({covers}), b AS (SELECT s.grain, CAST(s.rows AS DOUBLE) AS rows FROM sz s JOIN cv ON cv.v = s.grain GROUP BY ALL ORDER BY count(*) DESC LIMIT 1), "
        "one AS (SELECT s.grain, s.rows, sum(greatest(b.rows - s.rows, 0)) AS gain FROM sz s JOIN cv ON cv.v = s.grain CROSS JOIN b WHERE s.grain <> b.grain GROUP BY ALL ORDER BY gain DESC, s.rows, s.grain LIMIT 1), "
        "two AS (SELECT s.grain, s.rows, sum(greatest(CASE WHEN EXISTS (SELECT 1 FROM cv c2, one WHERE c2.v = one.grain AND c2.w = cv.w) THEN least(b.rows, (SELECT rows FROM one)) ELSE b.rows END - s.rows, 0)) AS gain "
        "FROM sz s JOIN cv ON cv.v = s.grain CROSS JOIN b WHERE s.grain <> b.grain AND s.grain <> (SELECT grain FROM one) GROUP BY s.grain, s.rows ORDER BY gain DESC, s.rows, s.grain LIMIT 1), "
        "st AS (SELECT 0 AS step, grain, CAST(NULL AS DOUBLE) AS gain, rows FROM b UNION ALL SELECT 1, grain, CAST(gain AS DOUBLE), CAST(rows AS DOUBLE) FROM one UNION ALL SELECT 2, grain, CAST(gain AS DOUBLE), CAST(rows AS DOUBLE) FROM two), "
        "n AS (SELECT CAST(count(*) AS DOUBLE) AS k FROM sz) "
        "SELECT step, grain, gain, n.k * b.rows - coalesce(sum(gain) OVER (ORDER BY step), 0) AS total_time, (n.k * b.rows - coalesce(sum(gain) OVER (ORDER BY step), 0)) / n.k AS avg_time, "
        "sum(st.rows) OVER (ORDER BY step) AS total_space FROM (SELECT * FROM st) st CROSS JOIN n CROSS JOIN (SELECT rows FROM b) b"
    ).replace("SELECT step, grain, gain, n.k", "SELECT CAST(step AS INTEGER) AS step, grain, gain, n.k")
