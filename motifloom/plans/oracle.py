"""DuckDB SQL that follows the definitions with windows of text and LIKE; independent of the bit recurrences."""

from __future__ import annotations

EVENT_ITEM = "upper(substr(event_type, 1, 1))"


def events(first: int | None = None, item: str = EVENT_ITEM) -> str:
    """CTE ev(seq_id, pos, item), of all events or the first."""
    some = "" if first is None else f" WHERE pos <= {first}"
    return f"ev AS (SELECT 'all' AS seq_id, pos, item FROM (SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, {item} AS item FROM events){some})"


def planted(first: int, m: int, block: int) -> str:
    return (
        events(first).replace("ev AS", "base AS", 1)
        + f""", ev AS (SELECT b.seq_id, b.pos, CASE WHEN mo.item IS NOT NULL AND NOT ((b.pos - 1) % {block} = 5 AND ((b.pos - 1) // {block}) % 4 = 1) THEN mo.item ELSE b.item END AS item
  FROM base b LEFT JOIN base mo ON mo.pos <= {m} AND mo.pos - 1 = (b.pos - 1) % {block})"""
    )


def strings(source: str = "ev") -> str:
    return f"s AS (SELECT seq_id, string_agg(item, '' ORDER BY pos) AS s FROM {source} GROUP BY seq_id)"


def alphabet(max_len: int) -> str:
    """CTE pat(pattern): all strings over the items up to a length."""
    parts = ["p1 AS (SELECT DISTINCT item AS pattern FROM ev)"]
    parts += [f"p{n} AS (SELECT a.pattern || b.pattern AS pattern FROM p{n - 1} a, p1 b)" for n in range(2, max_len + 1)]
    return ", ".join(parts) + ", pat AS (" + " UNION ALL ".join(f"SELECT pattern FROM p{n}" for n in range(1, max_len + 1)) + ")"


def given(patterns: list[str]) -> str:
    return "pat(pattern) AS (VALUES " + ", ".join(f"('{p}')" for p in patterns) + ")"


def hits(kind: str, tolerance: int, max_len: int) -> str:
    """CTE hit(seq_id, pattern, i, e): every start and error count that the definition allows."""
    sizes = ", ".join(f"({n})" for n in range(1, max_len + tolerance + 1))
    windows = f"""w AS (SELECT seq_id, i, n, substr(s, i, n) AS t FROM (SELECT seq_id, s, unnest(generate_series(1, length(s))) AS i FROM s), (VALUES {sizes}) v(n) WHERE i + n - 1 <= length(s))"""
    if kind == "insertion":
        like = "array_to_string(string_split(pattern, ''), '%')"
        return windows + f""", pl AS (SELECT pattern, length(pattern) AS m, {like} AS l FROM pat), hit AS (
  SELECT w.seq_id, pl.pattern, w.i, CAST(w.n - pl.m AS INTEGER) AS e FROM pl JOIN w ON substr(pl.pattern, 1, 1) = substr(w.t, 1, 1) AND w.n BETWEEN pl.m AND pl.m + CASE WHEN pl.m > 1 THEN {tolerance} ELSE 0 END AND w.t LIKE pl.l)"""
    return windows + f""", wl AS (SELECT *, '%' || array_to_string(string_split(substr(t, 2), ''), '%') || '%' AS l FROM w), hit AS (
  SELECT wl.seq_id, p.pattern, wl.i, CAST(length(p.pattern) - wl.n AS INTEGER) AS e FROM pat p JOIN wl ON substr(p.pattern, 1, 1) = substr(wl.t, 1, 1)
  AND wl.n BETWEEN greatest(1, length(p.pattern) - {tolerance}) AND length(p.pattern) AND substr(p.pattern, 2) LIKE wl.l)"""


FREQ = "f AS (SELECT pattern, CAST(length(pattern) AS INTEGER) AS pattern_len, CAST(count(DISTINCT (seq_id, i)) AS BIGINT) AS ft_freq FROM hit GROUP BY pattern)"


def repeating(source: str, kind: str, tolerance: int, max_len: int, min_freq: int) -> str:
    """CTEs up to r(pattern, pattern_len, ft_freq)."""
    return f"WITH {source}, {strings()}, {alphabet(max_len)}, {hits(kind, tolerance, max_len)}, {FREQ}, r AS (SELECT * FROM f WHERE ft_freq >= {min_freq})"


NON_TRIVIAL = "nt AS (SELECT * FROM r WHERE NOT EXISTS (SELECT 1 FROM r q WHERE q.ft_freq = r.ft_freq AND q.pattern_len > r.pattern_len AND contains(q.pattern, r.pattern)))"


def top(k: int, min_len: int) -> str:
    order = "ft_freq DESC, pattern_len DESC, pattern"
    return f"SELECT CAST(row_number() OVER (ORDER BY {order}) AS INTEGER) AS rank, pattern, pattern_len, ft_freq FROM nt WHERE pattern_len >= {min_len} ORDER BY {order} LIMIT {k}"


def sticky(first: int, every: int = 6, b: int = 1) -> str:
    """A query (pos, item) of the sequence that ``sequences.events_sticky`` builds."""
    number = f"list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1 + 5 * (event_id % {b})"
    item = EVENT_ITEM if b == 1 else f"substr('ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz', CAST({number} + 1 AS INTEGER), 1)"
    base = f"SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, {item} AS own, user_id FROM events QUALIFY pos <= {first}"
    runs = f"SELECT pos, own, sum(CASE WHEN pos = 1 OR user_id % {every} = 0 THEN 1 ELSE 0 END) OVER (ORDER BY pos) AS run FROM ({base})"
    return f"SELECT pos, first_value(own) OVER (PARTITION BY run ORDER BY pos) AS item FROM ({runs})"


def measured(runs: list[tuple[str, str, int]], settings: list[tuple[str, str, int, int, float]], min_freq: int, kind: str, max_len: int) -> str:
    """Candidates of a full search, its non-trivial patterns and the highest frequency of each setting.

    ``runs`` are (name, query of (pos, item), tolerance), ``settings`` (setting, name of its run, min_len, k, share). A level's occurrences are the frequent
    ones of the level before, one item longer: the earliest end of each start (insertion) or the fewest items left out (deletion).
    """
    ev = " UNION ALL ".join(f"SELECT '{name}' AS seq, {tolerance} AS tol, pos, item FROM ({source})" for name, source, tolerance in runs)
    parts = [f"ev AS MATERIALIZED ({ev})", "alpha AS MATERIALIZED (SELECT DISTINCT seq, item FROM ev)", "o1 AS MATERIALIZED (SELECT seq, tol, item AS pattern, pos AS s, pos AS e, 0 AS err FROM ev)"]
    for n in range(1, max_len + 1):
        if n > 1 and kind == "insertion":
            parts.append(f"o{n} AS MATERIALIZED (SELECT o.seq, o.tol, o.pattern || x.item AS pattern, o.s, min(x.pos) AS e, 0 AS err FROM o{n - 1} o SEMI JOIN f{n - 1} f ON o.seq = f.seq AND o.pattern = f.pattern JOIN ev x ON x.seq = o.seq AND x.pos > o.e AND x.pos < o.s + {n} + o.tol GROUP BY 1, 2, 3, 4)")
        elif n > 1:
            parts.append(f"o{n} AS MATERIALIZED (SELECT o.seq, o.tol, o.pattern || a.item AS pattern, o.s, CASE WHEN y.item = a.item THEN o.e + 1 ELSE o.e END AS e, CASE WHEN y.item = a.item THEN o.err ELSE o.err + 1 END AS err FROM o{n - 1} o SEMI JOIN f{n - 1} f ON o.seq = f.seq AND o.pattern = f.pattern JOIN alpha a ON a.seq = o.seq LEFT JOIN ev y ON y.seq = o.seq AND y.pos = o.e + 1 WHERE CASE WHEN y.item = a.item THEN o.err ELSE o.err + 1 END <= o.tol)")
        parts.append(f"f{n} AS MATERIALIZED (SELECT seq, pattern, {n} AS len, count(*) AS freq FROM o{n} GROUP BY 1, 2 HAVING count(*) >= {min_freq})")
    parts.append("r AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT * FROM f{n}" for n in range(1, max_len + 1)) + ")")
    parts.append("nt AS MATERIALIZED (SELECT * FROM r WHERE NOT EXISTS (SELECT 1 FROM r q WHERE q.seq = r.seq AND q.freq = r.freq AND q.len > r.len AND contains(q.pattern, r.pattern)))")
    parts.append("st(setting, seq, min_len, k, share) AS (VALUES " + ", ".join(f"('{a}', '{b}', {c}, {d}, {e})" for a, b, c, d, e in settings) + ")")
    size = "SELECT seq, any_value(tol) AS tol, count(*) AS n, count(DISTINCT item) AS width FROM ev GROUP BY 1"
    grown = f"SELECT seq, count(*) FILTER (WHERE len < {max_len}) AS grown FROM r GROUP BY 1"
    best = "SELECT st.setting, count(nt.pattern) AS max_k, max(nt.freq) AS top_freq FROM st LEFT JOIN nt ON nt.seq = st.seq AND nt.len >= st.min_len GROUP BY 1"
    return f"""WITH {", ".join(parts)} SELECT st.setting, CAST(z.n AS BIGINT) AS seq_len, CAST(z.width AS INTEGER) AS alphabet, CAST(z.tol AS INTEGER) AS tolerance, CAST(st.min_len AS INTEGER) AS min_len,
CAST(CASE WHEN st.share > 0 THEN greatest(1, round_even(st.share * b.max_k, 0)) ELSE st.k END AS BIGINT) AS k, CAST(b.max_k AS BIGINT) AS max_k, CAST(z.width * (1 + coalesce(g.grown, 0)) AS BIGINT) AS candidates, CAST(b.top_freq AS BIGINT) AS top_freq
FROM st JOIN ({size}) z ON z.seq = st.seq LEFT JOIN ({grown}) g ON g.seq = st.seq JOIN ({best}) b ON b.setting = st.setting"""
