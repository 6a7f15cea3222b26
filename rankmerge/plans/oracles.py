"""DuckDB SQL for the queries, written apart from the engine's plans: path-by-path walks, masks over ranges, plain joins."""

from __future__ import annotations

from ..model import match_rows, rows_of
from ..scenarios import DECLARED, EXAMPLE, HELD, LEVELS, THROUGH, column


def values(rows: list[tuple]) -> str:
    lit = lambda x: "'" + x + "'" if isinstance(x, str) else str(x)
    return "(VALUES " + ", ".join("(" + ", ".join(lit(x) for x in r) + ")" for r in rows) + ")"


def graph(name: str) -> str:
    left, right, pairs = DECLARED[name]
    concepts, attributes, edges = rows_of(name, {"L": left, "R": right})
    return f"""con(side, concept, n_attr, n_has) AS {values([r[1:] for r in concepts])},
att(side, concept, attr) AS {values([r[1:4] for r in attributes])},
ref(side, src, dst, label) AS {values([r[1:5] for r in edges] or [('-', '-', '-', '-')])},
mat(la, ra) AS {values([(r[2], r[4]) for r in match_rows(name, pairs)])}"""


def weights(name: str) -> str:
    """CTE mat(la, ra, w_lr, w_rl): of each match, the shares of distinct values that the other side has, table by table."""
    out = []
    for r in match_rows(name, DECLARED[name][2]):
        la, ra = r[2], r[4]
        table, col = column(la)
        if ra in THROUGH:
            by, where, key, met = THROUGH[ra]
            right = f"SELECT {col} AS v FROM {table} WHERE {met} IN (SELECT {key} FROM {by} WHERE {where})"
        else:
            right = f"SELECT {col} AS v FROM {table} WHERE {HELD[name][ra.split('.')[0]]}"
        out.append(f"""SELECT '{la}' AS la, '{ra}' AS ra, coalesce(n / nullif(l, 0), 0) AS w_lr, coalesce(n / nullif(r, 0), 0) AS w_rl FROM (SELECT
  (SELECT count(DISTINCT {col}) FROM {table}) AS l, (SELECT count(DISTINCT v) FROM ({right})) AS r, (SELECT count(DISTINCT {col}) FROM {table} WHERE {col} IN ({right})) AS n)""")
    return "mat AS (SELECT * FROM (" + " UNION ALL ".join(out) + ") WHERE w_lr > 0)"


def measured(name: str, und: str = "least(s_lr, s_rl)") -> str:
    """As similarity(), over matches weighed by values."""
    sql = similarity(name, und=und)
    declared = f"mat(la, ra) AS {values([(r[2], r[4]) for r in match_rows(name, DECLARED[name][2])])}"
    lr, rl = "max(1.0::DOUBLE / (1.0 + abs(a.level - b.level))) AS best FROM share a JOIN mat ON la = a.attr", "max(1.0::DOUBLE / (1.0 + abs(a.level - b.level))) AS best FROM share a JOIN mat ON ra = a.attr"
    if any(sql.count(x) != 1 for x in (declared, lr, rl)):
        raise ValueError("similarity() has changed")
    return sql.replace(declared, weights(name)).replace(lr, lr.replace(") AS best", " * w_lr) AS best")).replace(rl, rl.replace(") AS best", " * w_rl) AS best"))


def walks(levels: int) -> str:
    return f"""walk AS (
  SELECT side, concept AS root, 0 AS level, concept, CAST(1 AS DOUBLE) AS mass FROM con
  UNION ALL
  SELECT w.side, w.root, w.level + 1, r.dst, w.mass / (c.n_attr + c.n_has)
  FROM walk w JOIN con c ON c.side = w.side AND c.concept = w.concept JOIN ref r ON r.side = w.side AND r.src = w.concept WHERE w.level < {levels}
)"""


def similarity(name: str, alpha: float | None = 1.0, levels: int | None = None, und: str = "least(s_lr, s_rl)", min_und: int = 0) -> str:
    k = "1.0" if alpha is None else f"{alpha}::DOUBLE / ({alpha} + abs(a.level - b.level))"
    return f"""WITH RECURSIVE {graph(name)},
{walks(LEVELS[name] if levels is None else levels)},
share AS (SELECT w.side, root, level, attr, sum(mass / (n_attr + n_has)) AS share FROM walk w JOIN con c ON c.side = w.side AND c.concept = w.concept JOIN att t ON t.side = w.side AND t.concept = w.concept GROUP BY ALL),
lr AS (SELECT a.root AS left_id, b.root AS right_id, a.level, a.attr, a.share, max({k}) AS best FROM share a JOIN mat ON la = a.attr JOIN share b ON b.attr = ra AND a.side = 'L' AND b.side = 'R' GROUP BY ALL),
rl AS (SELECT b.root AS left_id, a.root AS right_id, a.level, a.attr, a.share, max({k}) AS best FROM share a JOIN mat ON ra = a.attr JOIN share b ON b.attr = la AND a.side = 'R' AND b.side = 'L' GROUP BY ALL),
two AS (SELECT left_id, right_id, CAST(round(sum(share * best) * 1e9) AS BIGINT) AS s_lr FROM lr GROUP BY ALL),
tow AS (SELECT left_id, right_id, CAST(round(sum(share * best) * 1e9) AS BIGINT) AS s_rl FROM rl GROUP BY ALL),
sim AS (SELECT left_id, right_id, coalesce(s_lr, 0) AS s_lr, coalesce(s_rl, 0) AS s_rl FROM two FULL JOIN tow USING (left_id, right_id)),
non AS (SELECT *, CAST({und} AS BIGINT) AS s_und FROM sim WHERE (s_lr > 0 OR s_rl > 0)),
corr AS (SELECT CAST(row_number() OVER (ORDER BY left_id, right_id) - 1 AS INTEGER) AS bit, left_id, right_id, s_lr, s_rl, s_und FROM non WHERE s_und >= {min_und})"""


def example(x3: int) -> str:
    rows = [(k, a, b, (x3 if k == 3 else s) * 10**6, t * 10**6) for k, (a, b, s, t) in enumerate(EXAMPLE)]
    return f"WITH RECURSIVE lit(bit, left_id, right_id, s_lr, s_rl) AS {values(rows)}, corr AS (SELECT *, least(s_lr, s_rl) AS s_und FROM lit)"


def ranking(k: int, theta: tuple[float, float] = (1.0, 1.0), fixed: dict[int, bool] | None = None) -> str:
    """CTEs cost, flip, asg, bits over a CTE corr; every mask over the k - 1 lowest positions is ranked."""
    fixed = fixed or {}
    j = max(0, k - 1)
    never = ", ".join(str(b) for b in fixed) or "-1"
    on = " OR ".join(f"(bit = {b} AND {str(v).lower()})" for b, v in fixed.items()) or "false"
    return f""",
cost AS (SELECT *, CAST(floor(s_und * {theta[0]}::DOUBLE) AS BIGINT) AS c0, CAST(floor((1000000000 - s_und) * {theta[1]}::DOUBLE) AS BIGINT) AS c1, bit IN ({never}) AS fixed, ({on}) AS verdict FROM corr),
flip AS (SELECT *, c1 <= c0 AS best, abs(c1 - c0) AS delta, CAST(row_number() OVER (ORDER BY abs(c1 - c0), bit) - 1 AS INTEGER) AS pos FROM cost WHERE NOT fixed),
low AS (SELECT * FROM flip WHERE pos < {j}),
mask AS (SELECT unnest(range(CAST(power(2, (SELECT count(*) FROM low)) AS BIGINT))) AS mask),
sums AS (SELECT mask, CAST(coalesce(sum(CASE WHEN (mask >> pos) & 1 = 1 THEN delta END), 0) AS BIGINT) AS delta, coalesce(string_agg(CASE WHEN (mask >> pos) & 1 = 1 THEN CAST(bit AS VARCHAR) END, ',' ORDER BY bit), '') AS flipped FROM mask LEFT JOIN low ON true GROUP BY mask),
asg AS (SELECT * FROM (SELECT *, CAST(row_number() OVER (ORDER BY delta, mask) AS INTEGER) AS rank FROM sums) WHERE rank <= {k}),
bits AS (
  SELECT rank, bit, best <> (pos < {j} AND (mask >> pos) & 1 = 1) AS used FROM asg, flip
  UNION ALL SELECT rank, bit, verdict FROM asg, cost WHERE fixed
),
base AS (SELECT CAST(sum(CASE WHEN fixed THEN CASE WHEN verdict THEN c1 ELSE c0 END ELSE least(c0, c1) END) AS BIGINT) AS base, count(*) AS n FROM cost),
lam AS (SELECT min(greatest(s_lr, s_rl)) AS lambda_units FROM corr WHERE bit IN (SELECT bit FROM bits WHERE used))"""


TOP = " SELECT rank, delta, flipped, base + delta AS cost_units, round((base + delta) / n / 1e9, 6) AS cost FROM asg, base"
ACTION = "CASE WHEN s_lr >= lambda_units AND s_rl >= lambda_units THEN 'merge' WHEN s_lr >= lambda_units THEN 'right_has_left' WHEN s_rl >= lambda_units THEN 'left_has_right' ELSE 'none' END"


def decisions(lam: int | None = None, rules: str | None = None) -> str:
    act = ACTION if rules is None else rules
    return f""",
chosen AS (SELECT {lam if lam is not None else 'lambda_units'} AS lambda_units FROM lam),
dec AS (SELECT rank, bit, left_id, right_id, {act} AS action FROM bits JOIN corr USING (bit), chosen WHERE used)"""


CLASSES = """,
node AS (SELECT rank, side || '.' || concept AS node FROM con, (SELECT DISTINCT rank FROM dec)),
link AS (SELECT rank, 'L.' || left_id AS a, 'R.' || right_id AS b FROM dec WHERE action = 'merge'),
both_ AS (SELECT rank, a, b FROM link UNION SELECT rank, b, a FROM link),
reach AS (SELECT rank, node AS a, node AS b FROM node UNION SELECT r.rank, r.a, l.b FROM reach r JOIN both_ l ON l.rank = r.rank AND l.a = r.b),
cls AS (SELECT rank, a AS node, min(b) AS class_id FROM reach GROUP BY rank, a)"""

EDGES = """,
new_ AS (
  SELECT d.rank, d.bit, CASE WHEN action = 'left_has_right' THEN l.class_id ELSE r.class_id END AS src, CASE WHEN action = 'left_has_right' THEN r.class_id ELSE l.class_id END AS dst
  FROM dec d JOIN cls l ON l.rank = d.rank AND l.node = 'L.' || left_id JOIN cls r ON r.rank = d.rank AND r.node = 'R.' || right_id
  WHERE action IN ('left_has_right', 'right_has_left') AND l.class_id <> r.class_id
),
edge AS (
  SELECT s.rank, s.class_id AS src, d.class_id AS dst, label, 'source' AS origin FROM ref JOIN cls s ON s.node = ref.side || '.' || ref.src JOIN cls d ON d.node = ref.side || '.' || ref.dst AND d.rank = s.rank
  UNION SELECT rank, src, dst, 'integrated', 'integrated' FROM new_
)"""

ATTRIBUTES = """,
own AS (SELECT c.rank, class_id, side || '.' || attr AS attr, split_part(attr, '.', 2) AS name FROM att JOIN cls c ON c.node = side || '.' || concept),
met AS (SELECT a.rank, a.attr AS a, b.attr AS b, a.class_id AS ka, b.class_id AS kb FROM mat JOIN own a ON a.attr = 'L.' || la JOIN own b ON b.attr = 'R.' || ra AND b.rank = a.rank),
met2 AS (SELECT * FROM met UNION ALL SELECT rank, b, a, kb, ka FROM met),
one_ AS (SELECT rank, src, dst FROM new_ n WHERE NOT EXISTS (SELECT 1 FROM new_ o WHERE o.rank = n.rank AND o.src = n.dst AND o.dst = n.src AND o.bit < n.bit AND NOT EXISTS (SELECT 1 FROM new_ p WHERE p.rank = n.rank AND p.src = n.src AND p.dst = n.dst AND p.bit < o.bit))),
gone AS (SELECT DISTINCT m.rank, a AS attr FROM met2 m JOIN one_ o ON o.rank = m.rank AND o.src = m.ka AND o.dst = m.kb),
grp AS (SELECT rank, attr AS a, attr AS b FROM own UNION SELECT g.rank, g.a, m.b FROM grp g JOIN met2 m ON m.rank = g.rank AND m.a = g.b AND m.ka = m.kb),
rep AS (SELECT rank, a AS attr, min(b) AS g FROM grp GROUP BY ALL),
attr_ AS (
  SELECT o.rank, class_id, min(name) AS name, string_agg(o.attr, ',' ORDER BY o.attr) AS provenance
  FROM own o JOIN rep USING (rank, attr) WHERE NOT EXISTS (SELECT 1 FROM gone x WHERE x.rank = o.rank AND x.attr = o.attr) GROUP BY o.rank, class_id, g
)"""


def synthetic(scenarios: int) -> str:
    h = lambda x: f"((({x}) * 1103515245 + 12345) % 2147483648 * 1103515245 + 12345) % 2147483648 // 65536 % 1001"
    item = "((p1 * 100 + q1) * 100 + p2) * 100 + q2"
    return f"""WITH base AS (SELECT id, id * 1000003 AS s, 2 + {h('id * 1000003')} % 9 AS m FROM (SELECT unnest(range({scenarios})) AS id)),
side AS (SELECT id, s, p, 3 + {h('s + p')} % 18 AS c FROM (SELECT id, s, unnest(range(1, m + 1)) AS p FROM base)),
con AS (SELECT id, s, p, unnest(range(1, c + 1)) AS q FROM side),
pair AS (SELECT a.id, a.s, a.p AS p1, a.q AS q1, b.p AS p2, b.q AS q2 FROM con a JOIN con b ON a.id = b.id AND a.p < b.p),
draw AS (SELECT *, {h(f's + ({item}) * 2')} AS v, {h(f's + ({item}) * 2 + 1')} AS w FROM pair),
corr AS (SELECT id, row_number() OVER (PARTITION BY id ORDER BY p1, q1, p2, q2) - 1 AS bit, v * 1000000 AS s_lr, w * 1000000 AS s_rl, least(v, w) * 1000000 AS s_und FROM draw WHERE v > 0 OR w > 0),
flip AS (SELECT *, 1000000000 - s_und <= s_und AS best, abs(1000000000 - 2 * s_und) AS delta, row_number() OVER (PARTITION BY id ORDER BY abs(1000000000 - 2 * s_und), bit) - 1 AS pos FROM corr)"""
