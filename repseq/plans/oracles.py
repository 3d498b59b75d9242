"""SQL that states the methods' answers by other algorithms than the engine's."""

from __future__ import annotations

#: Sequence databases as (seq_id, pos, sym).
DB = {
    "role3": "SELECT conv_id AS seq_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS pos, role AS sym FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL AND role IS NOT NULL",
    "user5": "SELECT user_id AS seq_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, event_type AS sym FROM events",
    "order5": "SELECT o_custkey AS seq_id, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS pos, o_orderpriority AS sym FROM orders",
    "cust25": "SELECT o_custkey AS seq_id, row_number() OVER (PARTITION BY o_custkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey) AS pos, p_brand AS sym FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey",
    "tag18": "SELECT page_id AS seq_id, unnest(range(1, len(t) + 1)) AS pos, unnest(t) AS sym FROM (SELECT page_id, list_transform(regexp_extract_all(html, '<([a-zA-Z][a-zA-Z0-9]*)', 1), lambda x: lower(x)) AS t FROM pages)",
}
DB["purchase_events"] = DB["user5"].replace("FROM events", "FROM events WHERE event_type IN ('click', 'purchase')")


def base(db: str) -> str:
    return f"""s AS ({DB[db]}),
occ AS (SELECT *, row_number() OVER (PARTITION BY seq_id, sym ORDER BY pos) AS rk FROM s),
cum AS (SELECT p.seq_id, x.sym, p.pos, count(*) FILTER (o.pos <= p.pos) AS cnt
  FROM s p JOIN (SELECT DISTINCT seq_id, sym FROM s) x USING (seq_id)
  JOIN s o ON o.seq_id = x.seq_id AND o.sym = x.sym GROUP BY ALL)"""


def levels(db: str, min_sup: int | str, cap: int) -> str:
    """CTEs ``inst(pattern, len, seq_id, k, last)``: occurrence sets of all frequent patterns."""
    return f"""{base(db)},
good AS (SELECT sym FROM s GROUP BY sym HAVING count(*) >= {min_sup}),
inst AS (
  SELECT sym AS pattern, 1 AS len, seq_id, rk AS k, pos AS last FROM occ WHERE sym IN (SELECT sym FROM good)
  UNION ALL
  SELECT x.pattern || '>' || x.sym, x.len + 1, x.seq_id, x.k, o.pos
  FROM (SELECT i.pattern, i.len, i.seq_id, i.k, c.sym,
          i.k + max(c.cnt + 1 - i.k) OVER (PARTITION BY i.pattern, i.seq_id, c.sym ORDER BY i.k) AS r
        FROM inst i JOIN cum c ON c.seq_id = i.seq_id AND c.pos = i.last
        WHERE i.len < {cap} AND c.sym IN (SELECT sym FROM good)) x
  JOIN occ o ON o.seq_id = x.seq_id AND o.sym = x.sym AND o.rk = x.r
  QUALIFY count(*) OVER (PARTITION BY x.pattern, x.sym) >= {min_sup}),
freq AS (SELECT pattern, len, count(*)::BIGINT AS rep_support, count(DISTINCT seq_id)::BIGINT AS n_seqs FROM inst GROUP BY ALL)"""


OUT = "pattern, len::INTEGER AS len, rep_support, n_seqs"
SHORTER = """shorter AS (SELECT DISTINCT array_to_string(list_concat(p[1:j - 1], p[j + 1:]), '>') AS pattern, rep_support
  FROM (SELECT string_split(pattern, '>') AS p, rep_support, len FROM freq WHERE len > 1), LATERAL (SELECT unnest(range(1, len + 1)) AS j))"""


def frequent(db: str, min_sup: int, cap: int = 50) -> str:
    return f"WITH RECURSIVE {levels(db, min_sup, cap)} SELECT {OUT} FROM freq"


def closed_cte(db: str, min_sup: int) -> str:
    return f"""{levels(db, min_sup, 50)}, {SHORTER},
closed AS (SELECT {OUT} FROM freq ANTI JOIN shorter USING (pattern, rep_support))"""


def closed(db: str, min_sup: int, select: str = "SELECT * FROM closed", more: str = "") -> str:
    return f"WITH RECURSIVE {closed_cte(db, min_sup)}{more} {select}"


def values(patterns: list[str]) -> str:
    return "SELECT unnest([" + ", ".join(f"'{p}'" for p in patterns) + "]) AS pattern"


def counters(db: str, patterns: list[str]) -> str:
    """CTE ``per_seq(pattern, seq_id, n)`` by layer counters over each sequence."""
    return f"""s AS ({DB[db]}),
packed AS (SELECT seq_id, list(sym ORDER BY pos) AS syms FROM s GROUP BY seq_id),
pats AS (SELECT pattern, string_split(pattern, '>') AS p FROM ({values(patterns)})),
st AS (
  SELECT seq_id, pattern, p, syms, 0 AS i, list_transform(p, lambda e: 0) AS c FROM packed, pats
  UNION ALL
  SELECT seq_id, pattern, p, syms, i + 1,
    list_transform(p, lambda e, j: c[j] + CASE WHEN e = syms[i + 1] AND (j = 1 OR c[j - 1] > c[j]) THEN 1 ELSE 0 END)
  FROM st WHERE i < len(syms)),
per_seq AS (SELECT pattern, seq_id, c[len(p)]::BIGINT AS n FROM st WHERE i = len(syms))"""


def support(db: str, patterns: list[str]) -> str:
    return f"""WITH RECURSIVE {counters(db, patterns)}
SELECT pattern, len(string_split(pattern, '>'))::INTEGER AS len, sum(n)::BIGINT AS rep_support, (count(*) FILTER (n > 0))::BIGINT AS n_seqs
FROM per_seq GROUP BY pattern"""


def vectors(db: str, pattern: str) -> str:
    """CTE ``v(seq_id, l)`` of all position vectors, and ``n(seq_id, size)``."""
    p = pattern.split(">")
    cols = ", ".join(f"s{k}.pos" for k in range(len(p)))
    joins = " ".join(f"JOIN s s{k} ON s{k}.seq_id = s0.seq_id AND s{k}.sym = '{x}' AND s{k}.pos > s{k - 1}.pos" for k, x in enumerate(p) if k)
    return f"""s AS ({DB[db]}), n AS (SELECT seq_id, max(pos) AS size FROM s GROUP BY seq_id),
v AS (SELECT s0.seq_id, [{cols}] AS l FROM s s0 {joins} WHERE s0.sym = '{p[0]}'),
iv AS (SELECT DISTINCT seq_id, l[1] AS a, l[-1] AS b FROM v)"""


def measure(db: str, pattern: str, name: str) -> str:
    """One alternative measure from the list of all position vectors."""
    m = len(pattern.split(">"))
    alphabet = ", ".join(sorted({f"'{x}'" for x in pattern.split(">")}))
    body = {
        "all": "SELECT count(*) FROM v",
        "seq": "SELECT count(DISTINCT seq_id) FROM v",
        "minwin": "SELECT count(*) FROM iv WHERE NOT EXISTS (SELECT 1 FROM iv i WHERE i.seq_id = iv.seq_id AND i.a >= iv.a AND i.b <= iv.b AND (i.a, i.b) != (iv.a, iv.b))",
        "gap0_1": "SELECT count(*) FROM v WHERE len(list_filter(l, lambda x, j: j > 1 AND x - l[j - 1] - 1 > 1)) = 0",
        "span2": f"SELECT count(*) FROM iv WHERE b - a + 1 - {m} <= 2",
        "span_any": "SELECT count(*) FROM iv",
        "iter": f"""SELECT count(*) FROM v WHERE NOT EXISTS (SELECT 1 FROM s WHERE s.seq_id = v.seq_id AND s.sym IN ({alphabet})
          AND s.pos BETWEEN l[1] AND l[-1] AND NOT list_contains(l, s.pos))""",
    }
    for w in (3, 4):
        for part, lo, hi in (("", "1", f"size - {w} + 1"), ("_partial", f"2 - {w}", "size")):
            body[f"win{w}{part}"] = f"""SELECT count(*) FROM (SELECT seq_id, unnest(range({lo}, {hi} + 1)) AS at FROM n) w
              WHERE EXISTS (SELECT 1 FROM iv WHERE iv.seq_id = w.seq_id AND iv.a >= w.at AND iv.b <= w.at + {w - 1})"""
    return body[name]


def compare(db: str, patterns: list[str], names: list[str]) -> str:
    rep = support(db, patterns)
    parts = [
        f"SELECT '{p}' AS pattern, '{m}' AS measure, ({body})::DECIMAL(38,0) AS value FROM (SELECT 1)"
        for p in patterns
        for m in names
        if m != "rep"
        for body in [f"WITH {vectors(db, p)} {measure(db, p, m)}"]
    ]
    if "rep" in names:
        parts.append(f"SELECT pattern, 'rep' AS measure, rep_support::DECIMAL(38,0) AS value FROM ({rep})")
    return " UNION ALL ".join(parts)


def sequential(db: str, min_sup: int, cap: int = 50) -> str:
    """CTEs ``freq(pattern, len, rep_support)`` where rep_support counts sequences."""
    return f"""s AS ({DB[db]}),
e AS (
  SELECT sym AS pattern, 1 AS len, seq_id, min(pos) AS last FROM s WHERE sym IN (SELECT sym FROM s GROUP BY sym HAVING count(DISTINCT seq_id) >= {min_sup}) GROUP BY sym, seq_id
  UNION ALL
  SELECT pattern, len, seq_id, last FROM (
    SELECT e.pattern || '>' || s.sym AS pattern, e.len + 1 AS len, e.seq_id, min(s.pos) AS last
    FROM e JOIN s ON s.seq_id = e.seq_id AND s.pos > e.last WHERE e.len < {cap} GROUP BY e.pattern, s.sym, e.len, e.seq_id)
  QUALIFY count(*) OVER (PARTITION BY pattern) >= {min_sup}),
freq AS (SELECT pattern, len, count(*)::BIGINT AS rep_support FROM e GROUP BY ALL)"""


def brute_levels(db: str, min_sup: int, cap: int, measures: str, column: str) -> str:
    """Patterns up to ``cap`` symbols whose measure, from all position vectors, reaches min_sup."""
    parts = []
    for m in range(1, cap + 1):
        cols = ", ".join(f"s{k}.pos" for k in range(m))
        name = " || '>' || ".join(f"s{k}.sym" for k in range(m))
        syms = ", ".join(f"s{k}.sym" for k in range(m))
        joins = " ".join(f"JOIN s s{k} ON s{k}.seq_id = s0.seq_id AND s{k}.pos > s{k - 1}.pos" for k in range(1, m))
        parts.append(f"SELECT {name} AS pattern, {m} AS len, s0.seq_id, [{cols}] AS l, [{syms}] AS p FROM s s0 {joins}")
    keep = {
        "win4": """SELECT DISTINCT pattern, len, seq_id, unnest(range(greatest(1, l[-1] - 3), least(l[1], size - 3) + 1)) AS at
            FROM v JOIN (SELECT seq_id, max(pos) AS size FROM s GROUP BY 1) USING (seq_id) WHERE l[-1] - l[1] < 4""",
        "iter": """SELECT pattern, len, seq_id FROM v WHERE NOT EXISTS (SELECT 1 FROM s WHERE s.seq_id = v.seq_id AND list_contains(v.p, s.sym)
            AND s.pos BETWEEN l[1] AND l[-1] AND NOT list_contains(l, s.pos))""",
        "minwin": """SELECT DISTINCT pattern, len, seq_id, l[1] AS a, l[-1] AS b FROM v WHERE NOT EXISTS (SELECT 1 FROM v i
            WHERE i.pattern = v.pattern AND i.seq_id = v.seq_id AND i.l[1] >= v.l[1] AND i.l[-1] <= v.l[-1] AND (i.l[1], i.l[-1]) != (v.l[1], v.l[-1]))""",
        "span2": "SELECT DISTINCT pattern, len, seq_id, l[1] AS a, l[-1] AS b FROM v WHERE l[-1] - l[1] + 1 - len <= 2",
    }[measures]
    return f"""WITH s AS ({DB[db]}), v AS ({" UNION ALL ".join(parts)}), k AS ({keep})
SELECT pattern, len::INTEGER AS len, count(*)::BIGINT AS {column} FROM k GROUP BY ALL HAVING count(*) >= {min_sup}"""


def leftmost(db: str, pattern: str) -> str:
    """Rows of the leftmost set with their position vectors, slot by slot."""
    p = pattern.split(">")
    parts = [f"i0 AS (SELECT seq_id, rk AS k, [pos] AS l, pos AS last FROM occ WHERE sym = '{p[0]}')"]
    for j, x in enumerate(p[1:], 1):
        parts.append(f"""i{j} AS (SELECT x.seq_id, x.k, list_append(x.l, o.pos) AS l, o.pos AS last
  FROM (SELECT i.*, i.k + max(c.cnt + 1 - i.k) OVER (PARTITION BY i.seq_id ORDER BY i.k) AS r
        FROM i{j - 1} i JOIN cum c ON c.seq_id = i.seq_id AND c.pos = i.last AND c.sym = '{x}') x
  JOIN occ o ON o.seq_id = x.seq_id AND o.sym = '{x}' AND o.rk = x.r)""")
    return f"""WITH {base(db)}, {", ".join(parts)}
SELECT seq_id, k::INTEGER AS k, array_to_string(l, '>') AS landmark, l[1]::INTEGER AS first_pos, last::INTEGER AS last_pos FROM i{len(p) - 1}"""


#: Extensions of equal support: (pattern, gap, symbol, longer), from deletions of longer frequent patterns.
EXTENSIONS = """ext AS (SELECT d.sub AS pattern, d.j - 1 AS gap, d.sym AS symbol, d.pattern AS longer
  FROM (SELECT pattern, array_to_string(list_concat(p[1:j - 1], p[j + 1:]), '>') AS sub, j, p[j] AS sym, rep_support
        FROM (SELECT pattern, string_split(pattern, '>') AS p, rep_support, len FROM freq WHERE len > 1), LATERAL (SELECT unnest(range(1, len + 1)) AS j)) d
  JOIN freq f ON f.pattern = d.sub AND f.rep_support = d.rep_support)"""


def border(db: str, min_sup: int) -> str:
    """Whether an equal-support extension moves no last position right, and the kind of the first one."""
    return f"""WITH RECURSIVE {levels(db, min_sup, 50)}, {EXTENSIONS},
moved AS (SELECT DISTINCT e.pattern, e.longer FROM ext e JOIN inst a ON a.pattern = e.pattern
  JOIN inst b ON b.pattern = e.longer AND b.seq_id = a.seq_id AND b.k = a.k WHERE b.last > a.last),
still AS (SELECT DISTINCT pattern FROM ext ANTI JOIN moved USING (pattern, longer)),
w AS (SELECT pattern, min(gap) AS gap FROM ext GROUP BY 1)
SELECT f.pattern, f.pattern IN (SELECT pattern FROM still) AS prunable,
  CASE WHEN w.gap IS NULL THEN NULL WHEN w.gap = 0 THEN 'prepend' WHEN w.gap = f.len THEN 'append' ELSE 'insert' END AS witness_kind
FROM freq f LEFT JOIN w USING (pattern)"""


def kinds(db: str, min_sup: int) -> str:
    return f"""WITH RECURSIVE {levels(db, min_sup, 50)}, {EXTENSIONS}
SELECT e.pattern, CASE WHEN e.gap = 0 THEN 'prepend' WHEN e.gap = f.len THEN 'append' ELSE 'insert' END AS kind, count(*) AS n
FROM ext e JOIN freq f USING (pattern) GROUP BY 1, 2"""
