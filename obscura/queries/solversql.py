"""SQL for DuckDB that solves problems of any number of terms, written from the definitions.

Every fragment is a list of CTEs over ``p(pid, m, i, level, volume)``; ``pp`` holds a
problem's m, t and a. Entropies (h) and local costs (q) are whole numbers of 10**-12,
summed exactly; the searches keep one state for each product, a text at a time.
"""

from __future__ import annotations

from obscura.queries.lexsql import TERMS

SEG = 1_000_000
#: Problems of all sentences of the corpus.
SENTENCES = f"{TERMS},\np AS MATERIALIZED (SELECT doc_id * {SEG} + seg_no AS pid, m, i, level, volume FROM ranked JOIN path USING (word))"
#: The key of a sentence again.
KEYS = f"pid // {SEG} AS doc_id, CAST(pid % {SEG} AS INT) AS seg_no"
RATED = "round(a / (m * m) * pow(h / 1e12 - log2(t), 2) + q / 1e12, 9)"


def rated(h: str, q: str) -> str:
    return RATED.replace("h / 1e12", f"({h}) / 1e12").replace("q / 1e12", f"({q}) / 1e12")


def targets(t: str = "@t", a: str = "@a") -> str:
    """pp: a problem's m, t, a; e: its entropies and local costs; roots, s0 (the start), and their sums."""
    return f"""
pp AS MATERIALIZED (SELECT pid, any_value(m) AS m, CAST({t} AS BIGINT) AS t, CAST({a} AS DOUBLE) AS a FROM p GROUP BY pid),
{TABLES}"""


TABLES = f"""
e0 AS (SELECT p.pid, pp.m, t, a, i, level, volume::DOUBLE AS v, floor(log2(volume) * 1e12 + 0.5)::BIGINT AS h,
  floor((1 - a) / pp.m * pow(log2(volume) - log2(t) / pp.m, 2) * 1e12 + 0.5)::BIGINT AS q FROM p JOIN pp USING (pid)),
e AS MATERIALIZED (SELECT * FROM e0),
st AS MATERIALIZED (SELECT pid, any_value(m) AS m, any_value(t) AS t, any_value(a) AS a, i, coalesce(min(level) FILTER (WHERE pow(v, m) >= t), max(level)) AS l, max(level) AS top FROM e GROUP BY pid, i),
roots AS MATERIALIZED (SELECT e.pid, product(v) AS product, sum(h)::BIGINT AS h, sum(q)::BIGINT AS q, list(top ORDER BY e.i) AS lv FROM st JOIN e ON e.pid = st.pid AND e.i = st.i AND level = top GROUP BY e.pid),
s0 AS MATERIALIZED (SELECT e.pid, any_value(e.m) AS m, any_value(e.t) AS t, any_value(e.a) AS a, product(v) AS product, sum(h)::BIGINT AS h, sum(q)::BIGINT AS q, list(l ORDER BY e.i) AS lv
  FROM st JOIN e ON e.pid = st.pid AND e.i = st.i AND level = l GROUP BY e.pid)"""

#: sol: the least domain of at least t, ties by the least levels.
LEAST_DOMAIN = """
d AS (SELECT pid, 0::BIGINT AS i, 1.0::DOUBLE AS v, []::INT[] AS lv FROM pp
  UNION ALL SELECT d.pid, e.i, d.v * e.v AS v, min(list_append(d.lv, e.level)) AS lv FROM d JOIN e ON e.pid = d.pid AND e.i = d.i + 1 WHERE d.v < e.t GROUP BY d.pid, e.i, d.v * e.v),
sol AS MATERIALIZED (SELECT pid, lv FROM (SELECT d.pid, list_resize(lv, m, 0) AS lv, row_number() OVER (PARTITION BY d.pid ORDER BY v, list_resize(lv, m, 0)) AS k FROM d JOIN pp USING (pid) WHERE v >= t) WHERE k = 1)"""

#: sol: the least cost; states dearer than the start, the roots or one climbing term are left out.
LEAST_COST = f"""
flat AS (SELECT pid, sum(q)::BIGINT AS q FROM e WHERE level = 0 GROUP BY pid),
lone AS (SELECT e.pid, min({rated("e.h", "flat.q - z.q + e.q").replace("m * m", "e.m * e.m").replace("log2(t)", "log2(e.t)").replace("a /", "e.a /")}) AS cost FROM e JOIN flat USING (pid) JOIN e z ON z.pid = e.pid AND z.i = e.i AND z.level = 0 WHERE e.v >= e.t GROUP BY e.pid),
bd AS MATERIALIZED (SELECT pid, least(coalesce(lone.cost, 1e300), CASE WHEN s0.product >= t THEN {rated("s0.h", "s0.q")} ELSE 1e300 END,
  CASE WHEN roots.product >= t THEN {rated("roots.h", "roots.q")} ELSE 1e300 END) AS bound FROM s0 JOIN roots USING (pid) LEFT JOIN lone USING (pid)),
lows AS (SELECT pid, i, coalesce(sum(min(q)) OVER (PARTITION BY pid ORDER BY i DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS rest FROM e GROUP BY pid, i),
f AS MATERIALIZED (SELECT e.*, rest, bound FROM e JOIN lows USING (pid, i) JOIN bd USING (pid) WHERE bound < 1e300),
c AS (SELECT pid, 0::BIGINT AS i, 1.0::DOUBLE AS v, 0::BIGINT AS h, {{'q': 0::BIGINT, 'lv': []::INT[]}} AS k FROM pp
  UNION ALL SELECT c.pid, f.i, c.v * f.v AS v, any_value(c.h + f.h) AS h, min({{'q': c.k.q + f.q, 'lv': list_append(c.k.lv, f.level)}}) AS k FROM c JOIN f ON f.pid = c.pid AND f.i = c.i + 1
  WHERE (c.k.q + f.q + f.rest) / 1e12 + f.a / (f.m * f.m) * pow(greatest(0.0, (c.h + f.h) / 1e12 - log2(f.t)), 2) <= f.bound + 1e-8 GROUP BY c.pid, f.i, c.v * f.v),
sol AS MATERIALIZED (SELECT * FROM (SELECT pid, m, t, a, v AS product, h, q, lv, {RATED} AS cost, row_number() OVER (PARTITION BY pid ORDER BY {RATED}, lv) AS k
  FROM (SELECT c.pid, m, t, a, v, h, c.k.q AS q, c.k.lv AS lv FROM c JOIN pp USING (pid) WHERE i = m AND v >= t)) WHERE k = 1)"""

#: sol: the descent; every round takes the best single step, m rounds at most. Products up to 2**30 follow from
#: their logarithms, which are exact to 12 digits; larger ones exceed every t up to there.
DESCENT = f"""
ar AS MATERIALIZED (SELECT pid, list(hs ORDER BY i) AS hs, list(qs ORDER BY i) AS qs FROM (SELECT pid, i, list(h ORDER BY level) AS hs, list(q ORDER BY level) AS qs FROM e GROUP BY pid, i) GROUP BY pid),
g AS (SELECT pid, m, t, a, 0::BIGINT AS n, lv, product, h, q, CASE WHEN product >= t THEN {RATED} ELSE 1e300 END AS cost FROM s0
  UNION ALL SELECT pid, m, t, a, n + 1, list_transform(lv, lambda x, y: CASE WHEN y = b.pos THEN x + b.step ELSE x END), b.product, b.h, b.q, b.cost
  FROM (SELECT pid, any_value(m) AS m, any_value(t) AS t, any_value(a) AS a, any_value(n) AS n, any_value(lv) AS lv, any_value(cost) AS old,
      min({{'cost': {RATED}, 'x': x, 'pos': pos, 'step': step, 'product': product, 'h': h, 'q': q}}) FILTER (WHERE product >= t) AS b
    FROM (SELECT *, CASE WHEN h < 30e12 THEN round(pow(2, h / 1e12)) ELSE 1e300 END AS product
      FROM (SELECT pid, m, t, a, n, lv, cost, x, pos, step, h - hs[pos][lv[pos] + 1] + hs[pos][lv[pos] + 1 + step] AS h, q - qs[pos][lv[pos] + 1] + qs[pos][lv[pos] + 1 + step] AS q
        FROM (SELECT *, CASE WHEN x <= m THEN x ELSE 2 * m + 1 - x END AS pos, CASE WHEN x <= m THEN -1 ELSE 1 END AS step
          FROM (SELECT g.pid, m, t, a, n, lv, h, q, cost, hs, qs, unnest(range(1, 2 * m + 1)) AS x FROM g JOIN ar USING (pid) WHERE n < m AND cost > 0))
        WHERE lv[pos] + step >= 0 AND lv[pos] + step < len(hs[pos]))) GROUP BY pid) WHERE b.cost < old),
sol AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY pid ORDER BY n DESC) AS k FROM g) WHERE k = 1)"""


#: sol: the least cost again; states dearer than the descent are left out too, which large texts and thresholds need.
LEAST_COST_TIGHT = (
    DESCENT.replace("sol AS", "dsc AS")
    + ","
    + LEAST_COST.replace("least(coalesce(lone.cost, 1e300),", "least(coalesce(lone.cost, 1e300), dsc.cost,").replace("JOIN roots USING (pid)", "JOIN roots USING (pid) JOIN dsc USING (pid)").replace("SELECT pid, least(", "SELECT s0.pid, least(").replace("s0.product >= t", "s0.product >= s0.t").replace("roots.product >= t", "roots.product >= s0.t")
    .replace("round(a / (m * m) * pow((s0.h)", "round(s0.a / (s0.m * s0.m) * pow((s0.h)").replace("round(a / (m * m) * pow((roots.h)", "round(s0.a / (s0.m * s0.m) * pow((roots.h)").replace("(s0.h) / 1e12 - log2(t)", "(s0.h) / 1e12 - log2(s0.t)").replace("(roots.h) / 1e12 - log2(t)", "(roots.h) / 1e12 - log2(s0.t)")
)


def ball(delta: int, test: str = ">=") -> str:
    """sol: the best vector at most ``delta`` steps from the start; without rows where none is feasible."""
    groups = ["c0 AS (SELECT pid, 0::BIGINT AS i, 0::BIGINT AS w, 1.0::DOUBLE AS f, 0::BIGINT AS dh, 0::BIGINT AS dq, []::INT[] AS pos, []::INT[] AS up FROM pp)"]
    for k in range(1, delta + 1):
        groups.append(
            f"c{k} AS (SELECT c.pid, mv.i, c.w + mv.w AS w, c.f * mv.f AS f, c.dh + mv.dh AS dh, c.dq + mv.dq AS dq, list_append(c.pos, CAST(mv.i AS INT)) AS pos, list_append(c.up, mv.level) AS up "
            f"FROM c{k - 1} c JOIN mv ON mv.pid = c.pid AND mv.i > c.i AND c.w + mv.w <= {delta})"
        )
    every = " UNION ALL ".join(f"SELECT * FROM c{k}" for k in range(delta + 1))
    return f"""
mv AS MATERIALIZED (SELECT e.pid, e.i, e.level, abs(e.level - l)::BIGINT AS w, e.v / o.v AS f, e.h - o.h AS dh, e.q - o.q AS dq FROM e JOIN st ON st.pid = e.pid AND st.i = e.i JOIN e o ON o.pid = e.pid AND o.i = e.i AND o.level = l
  WHERE abs(e.level - l) BETWEEN 1 AND {delta}),
{", ".join(groups)},
x AS (SELECT x.pid, pos, up, lv, {rated("s0.h + dh", "s0.q + dq")} AS cost FROM ({every}) x JOIN s0 USING (pid) WHERE round(s0.product * f, 6) {test} t),
least_ AS (SELECT pid, min(cost) AS cost FROM x GROUP BY pid),
sol AS MATERIALIZED (SELECT pid, min(list_transform(lv, lambda z, y: coalesce(up[list_position(pos, CAST(y AS INT))], z))) AS lv, any_value(cost) AS cost FROM x JOIN least_ USING (pid, cost) GROUP BY pid)"""


def query(solver: str, select: str, t: int | str = 16, a: float | str = 0.5, problems: str = SENTENCES) -> str:
    return f"WITH RECURSIVE {problems},{targets(str(t), str(a))},{solver}\n{select}"


#: Levels of each sentence, and whether they reach t; the given relation where nothing does.
def shown(otherwise: str = "roots") -> str:
    return f"SELECT {KEYS}, array_to_string(coalesce(sol.lv, o.lv), ',') AS levels, sol.pid IS NOT NULL AS feasible FROM {otherwise} o LEFT JOIN sol USING (pid)"


#: ch: the chosen level of each term of the solved texts.
CHOSEN = "ch AS MATERIALIZED (SELECT e.pid, e.m, e.i, e.level, e.v AS volume FROM (SELECT pid, unnest(range(1, len(lv) + 1)) AS i, unnest(lv) AS l FROM sol) s JOIN e ON e.pid = s.pid AND e.i = s.i AND e.level = s.l)"
