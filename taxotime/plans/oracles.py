"""DuckDB SQL shared by the oracles of the hierarchy engine.

A version is a set of paths here, strings of one segment a level: a class above another takes its segment and pushes it one
level down, a class that goes leaves its segment to its children, a new leaf gets a segment behind all others. Preorder is
the order of the paths, postorder that of the paths with a last character behind them, a level the number of segments, and
a class is above another if its path begins the other's. So nothing here knows codes of a version before, or formulas.
"""

from __future__ import annotations

START = "TIMESTAMP '1995-01-01'"
END = "TIMESTAMP '9999-12-31'"

SMALL = """
  SELECT 'W' AS class_id, CAST(NULL AS VARCHAR) AS parent_id, '0' AS path
  UNION ALL SELECT 'R' || r_regionkey, 'W', '0/' || lpad(r_regionkey::VARCHAR, 10, '0') FROM region
  UNION ALL SELECT 'N' || n_nationkey, 'R' || n_regionkey, '0/' || lpad(n_regionkey::VARCHAR, 10, '0') || '/' || lpad(n_nationkey::VARCHAR, 10, '0') FROM nation"""
_BELOW = """
  UNION ALL SELECT '{p}' || {k}, 'N' || n_nationkey, '0/' || lpad(n_regionkey::VARCHAR, 10, '0') || '/' || lpad(n_nationkey::VARCHAR, 10, '0') || '/' || lpad({k}::VARCHAR, 10, '0')
  FROM {t} JOIN nation ON {n} = n_nationkey"""
GEO = SMALL + _BELOW.format(p="C", k="c_custkey", t="customer", n="c_nationkey")
SUP = SMALL + _BELOW.format(p="S", k="s_suppkey", t="supplier", n="s_nationkey")
PRODUCT = """
  SELECT 'ALL' AS class_id, CAST(NULL AS VARCHAR) AS parent_id, '0' AS path
  UNION ALL SELECT DISTINCT 'T:' || p_type, 'ALL', '0/' || rpad(p_type, 40, ' ') FROM part
  UNION ALL SELECT DISTINCT 'B:' || p_type || ':' || p_brand, 'T:' || p_type, '0/' || rpad(p_type, 40, ' ') || '/' || rpad(p_brand, 20, ' ') FROM part
  UNION ALL SELECT 'P' || p_partkey, 'B:' || p_type || ':' || p_brand, '0/' || rpad(p_type, 40, ' ') || '/' || rpad(p_brand, 20, ' ') || '/' || lpad(p_partkey::VARCHAR, 10, '0') FROM part"""
PATHS = {"geo": GEO, "sup": SUP, "product": PRODUCT}


def codes_of(part: str = "") -> str:
    over = f"PARTITION BY {part} " if part else ""
    return f"""row_number() OVER ({over}ORDER BY path) AS pre, row_number() OVER ({over}ORDER BY path || '~') AS post,
      CAST(length(path) - length(replace(path, '/', '')) + 1 AS BIGINT) AS lev"""


def coded(paths: str) -> str:
    return f"SELECT class_id, pre, post, CAST(lev AS INTEGER) AS lev FROM (SELECT class_id, {codes_of()} FROM ({paths}))"


def log(which: str = "geo", nations: bool = False, shifted: bool = False) -> str:
    at = "TIMESTAMP '1995-01-01' + to_days(CAST(floor(date_diff('second', TIMESTAMP '2024-01-01', ts) * 80 / 86400) AS INTEGER))"
    if shifted:
        at = f"greatest({at} + to_days(CAST((event_id % 7 - 3) * 30 AS INTEGER)), TIMESTAMP '1995-01-01')"
    top = "'ALL'" if which == "product" else "'N' || (user_id % 25)"
    own = "'N' || (user_id % 25)" if nations else {"geo": "'C' || user_id", "sup": "'S' || user_id", "product": "'P' || user_id"}[which]
    leaf = "'S'" if which == "geo" else "'X'"
    return f"""SELECT event_id AS seq, CASE event_type WHEN 'signup' THEN 'under' WHEN 'purchase' THEN 'over' ELSE 'delete' END AS op,
      CASE event_type WHEN 'signup' THEN {top} ELSE {own} END AS target,
      CASE event_type WHEN 'signup' THEN {leaf} || event_id WHEN 'purchase' THEN 'G' || event_id END AS new_id, {at} AS tm
    FROM events WHERE event_id % (SELECT greatest(1, count(*) // 400) FROM events) = 0 AND event_type IN ('signup', 'purchase', 'error')"""


#: The path of a class after a change: tp is the target's path, n the number of the change; x tells the row that comes in.
NEXT_PATH = """CASE WHEN x = 1 THEN CASE op WHEN 'under' THEN tp || '/z' || lpad(n::VARCHAR, 8, '0') ELSE tp END
     WHEN op = 'over' AND (path = tp OR starts_with(path, tp || '/')) THEN tp || '/0' || substr(path, length(tp) + 1)
     WHEN op = 'delete' AND starts_with(path, tp || '/') THEN tp || ':' || substr(path, length(tp) + 2) ELSE path END"""


def ctes(paths: str = GEO, changes: str | None = None, p: str = "") -> str:
    """CTEs: {p}st (classes by number of changes, with paths), {p}ver (versions of different time), {p}rows_of (class rows a
    version), {p}hist (with equal rows of following versions put together)."""
    return f"""{p}log AS (SELECT row_number() OVER (ORDER BY tm, seq) AS k, * FROM ({changes or log()})),
    {p}st AS (
      SELECT CAST(0 AS BIGINT) AS k, class_id, path FROM ({paths})
      UNION ALL
      SELECT n, CASE WHEN x = 1 THEN new_id ELSE class_id END, CASE WHEN tp IS NULL THEN path ELSE {NEXT_PATH} END
      FROM (SELECT s.*, s.k + 1 AS n, g.op, g.target, g.new_id, max(CASE WHEN s.class_id = g.target THEN s.path END) OVER () AS tp FROM {p}st s JOIN {p}log g ON g.k = s.k + 1) z, (VALUES (0), (1)) f(x)
      WHERE (x = 0 AND (tp IS NULL OR op <> 'delete' OR class_id <> target)) OR (x = 1 AND tp IS NOT NULL AND op <> 'delete' AND class_id = target)),
    {p}ver AS (SELECT row_number() OVER (ORDER BY tm) AS i, k, tm, lead(tm, 1, {END}) OVER (ORDER BY tm) AS nxt
      FROM (SELECT tm, max(k) AS k FROM (SELECT 0 AS k, {START} AS tm UNION ALL SELECT k, tm FROM {p}log) GROUP BY tm)),
    {p}rows_of AS (SELECT i, tm, nxt, class_id, path, {codes_of('i')} FROM {p}ver JOIN {p}st USING (k)),
    {p}hist AS (SELECT class_id, pre, post, lev, min(tm) AS vf, max(nxt) AS vt FROM
      (SELECT *, i - row_number() OVER (PARTITION BY class_id, pre, post, lev ORDER BY i) AS g FROM {p}rows_of) GROUP BY class_id, pre, post, lev, g)"""


def history(paths: str = GEO, changes: str | None = None) -> str:
    return "WITH RECURSIVE " + ctes(paths, changes)


def forest() -> str:
    """CTEs of three hierarchies, with prefixes geo_, sup_ and product_, and all_hist and all_rows over them."""
    parts = ",\n".join(ctes(PATHS[o], log(o), f"{o}_") for o in PATHS)
    union = lambda t, cols: " UNION ALL ".join(f"SELECT '{o}' AS ontology, {cols} FROM {o}_{t}" for o in PATHS)
    return f"""WITH RECURSIVE {parts}, all_hist AS ({union('hist', 'class_id, pre, post, lev, vf, vt')}), all_rows AS ({union('rows_of', 'i, tm, nxt, class_id, path, pre, post, lev')})"""


def retro(paths: str = GEO, nations: bool = False, extra: str = "", changes: str | None = None) -> str:
    """The whole relation of paths carried from change to change in order of arrival, each cutting or replacing what it
    overlaps; codes come at the end, version by version."""
    return f"""WITH RECURSIVE log AS (SELECT row_number() OVER (ORDER BY seq) AS k, * FROM ({changes or log('geo', nations, True)}) {extra}),
    st AS (
      SELECT CAST(0 AS BIGINT) AS k, class_id, path, {START} AS vf, {END} AS vt FROM ({paths})
      UNION ALL
      SELECT n, CASE WHEN x = 1 THEN new_id ELSE class_id END, CASE WHEN x = 2 OR NOT act OR tp IS NULL THEN path ELSE {NEXT_PATH} END,
        CASE WHEN x = 2 OR NOT act OR tp IS NULL THEN vf ELSE tm END, CASE WHEN NOT act OR tp IS NULL THEN vt WHEN x = 2 THEN tm ELSE {END} END
      FROM (SELECT s.*, s.k + 1 AS n, g.op, g.target, g.new_id, g.tm, (s.vf <= g.tm AND g.tm < s.vt) AS act,
          max(CASE WHEN s.class_id = g.target AND s.vf <= g.tm AND g.tm < s.vt THEN s.path END) OVER () AS tp FROM st s JOIN log g ON g.k = s.k + 1) z, (VALUES (0), (1), (2)) f(x)
      WHERE CASE WHEN tp IS NULL THEN x = 0
                 WHEN x = 0 THEN (NOT act AND vt <= tm) OR (act AND NOT (op = 'delete' AND class_id = target))
                 WHEN x = 1 THEN act AND op <> 'delete' AND class_id = target
                 ELSE act AND vf < tm END),
    fin AS (SELECT class_id, path, vf, vt FROM st WHERE k = (SELECT max(k) FROM st) AND vf < vt),
    ver AS (SELECT row_number() OVER (ORDER BY tm) AS i, tm, lead(tm) OVER (ORDER BY tm) AS nxt FROM (SELECT vf AS tm FROM fin UNION SELECT vt FROM fin)),
    rows_of AS (SELECT i, tm, nxt, class_id, path, {codes_of('i')} FROM ver JOIN fin ON vf <= tm AND tm < vt WHERE nxt IS NOT NULL),
    hist AS (SELECT class_id, pre, post, lev, min(tm) AS vf, max(nxt) AS vt FROM
      (SELECT *, i - row_number() OVER (PARTITION BY class_id, pre, post, lev ORDER BY i) AS g FROM rows_of) GROUP BY class_id, pre, post, lev, g)"""


def above(a: str, x: str) -> str:
    """``a`` is ``x`` or above it."""
    return f"({a}.path = {x}.path OR starts_with({x}.path, {a}.path || '/'))"


def path_of(class_id: str, depth: int = 99, t: str = "rows_of", name: str = "path") -> str:
    """CTEs: {name} (the classes from one class up, with steps and periods)."""
    return f""", x_{name} AS (SELECT * FROM {t} WHERE class_id = '{class_id}'),
  up_{name} AS (SELECT x.i, x.tm, x.nxt, r.class_id, x.lev - r.lev AS steps FROM x_{name} x JOIN {t} r ON r.i = x.i AND {above('r', 'x')} WHERE x.lev - r.lev <= {depth}),
  {name} AS (SELECT class_id, steps, min(tm) AS vf, max(nxt) AS vt FROM (SELECT *, i - row_number() OVER (PARTITION BY class_id, steps ORDER BY i) AS g FROM up_{name}) GROUP BY class_id, steps, g)"""


def on_path(class_id: str, depth: int = 99) -> str:
    return history() + path_of(class_id, depth)


DATED = "CAST(lev AS INTEGER) AS lev, strftime(vf, '%Y-%m-%d') AS valid_from, strftime(vt, '%Y-%m-%d') AS valid_to"


def at(column: str, t: str) -> str:
    return f"{column}vf <= TIMESTAMP '{t}' AND TIMESTAMP '{t}' < {column}vt"


DOSSIER = f"""(SELECT resource_id, row_number() OVER (PARTITION BY resource_id ORDER BY vf, o) AS version, vf, vt, class_id FROM
   (SELECT o_custkey AS resource_id, o_orderkey AS o, o_orderdate AS vf, lead(o_orderdate, 1, {END}) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS vt,
      CASE o_orderkey % 10 WHEN 7 THEN 'N' || n_nationkey WHEN 8 THEN 'R' || n_regionkey WHEN 9 THEN 'W' ELSE 'C' || o_custkey END AS class_id
    FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey))"""
SHIP = f"""(SELECT DISTINCT resource_id, version, vf, vt, product, sup FROM (SELECT l_partkey AS resource_id, 'P' || l_partkey AS product, 'S' || l_suppkey AS sup, l_shipdate AS shipped FROM lineitem)
   JOIN (SELECT l_partkey, l_shipdate, row_number() OVER (PARTITION BY l_partkey ORDER BY l_shipdate) AS version, l_shipdate AS vf, lead(l_shipdate, 1, {END}) OVER (PARTITION BY l_partkey ORDER BY l_shipdate) AS vt
     FROM (SELECT DISTINCT l_partkey, l_shipdate FROM lineitem)) ON resource_id = l_partkey AND shipped = vf)"""
TURNS = """(SELECT conv_id, turn, role, text FROM (SELECT *, row_number() OVER (PARTITION BY conv_id, turn ORDER BY role NULLS LAST, text NULLS LAST) AS n FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL) WHERE n = 1)"""


def literal(names: str, rows: list[tuple]) -> str:
    def one(v) -> str:
        return "NULL" if v is None else str(v).upper() if isinstance(v, bool) else f"'{v}'" if isinstance(v, str) else str(v)

    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(one, r)) + ')' for r in rows)}) t({names})"
