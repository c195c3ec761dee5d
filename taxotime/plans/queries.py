"""Registered queries of the hierarchy engine and, where SQL can say them, independent DuckDB oracles.

Oracles take post order from a second sort, ancestors from keys or paths, histories from a recursive query over paths that
steps from version to version (``oracles``); none uses the engine's replay, its closed forms or its rectangles.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import nav, timeline
from ..operators import baseline, bitemporal, constraint, cost, dag, encode, evolve, history, ops, pattern, query, resources, twig
from ..sources import layout, store
from ..sources.io import read_table
from . import oracles as O
from . import workloads as W

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
AT = "1998-06-01"


def register(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return put


def day(c: str | Column) -> Column:
    return F.date_format(c, "yyyy-MM-dd")


def codes(df: DataFrame) -> DataFrame:
    return df.select("class_id", "pre", "post", F.col("lev").cast("int").alias("lev"))


def dated(tree: DataFrame) -> DataFrame:
    return tree.select("class_id", "pre", "post", F.col("lev").cast("int").alias("lev"), day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


_SMALL, _GEO, _SUP, _PRODUCT, _DATED, _DOSSIER, _SHIP = O.SMALL, O.GEO, O.SUP, O.PRODUCT, O.DATED, O.DOSSIER, O.SHIP
coded_sql, literal, on_path = O.coded, O.literal, O.on_path


def history_sql(paths: str, nations: bool = False) -> str:
    return O.history(paths, O.log(nations=nations))


# --- codes and navigation -----------------------------------------------------------------------------------------


@register("encode_geo", coded_sql(_GEO))
def encode_geo(spark, d):
    return codes(W.geo(spark, d))


@register("encode_supplier", coded_sql(_SUP))
def encode_supplier(spark, d):
    return codes(W.suppliers(spark, d))


@register("encode_product", coded_sql(_PRODUCT))
def encode_product(spark, d):
    return codes(W.products(spark, d))


@register("descendants_region", "SELECT 'N' || n_nationkey AS class_id FROM nation WHERE n_regionkey = 1 UNION ALL SELECT 'C' || c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE n_regionkey = 1")
def descendants_region(spark, d):
    return nav.descendants(W.geo(spark, d), "R1").select("class_id")


@register("ancestors_customer", """SELECT 'N' || n_nationkey AS class_id, 1 AS steps FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_custkey = 7
  UNION ALL SELECT 'R' || n_regionkey, 2 FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_custkey = 7 UNION ALL SELECT 'W', 3""")
def ancestors_customer(spark, d):
    return nav.ancestors(W.geo(spark, d), "C7").select("class_id", F.col("steps").cast("int").alias("steps"))


@register("children_nation", "SELECT 'C' || c_custkey AS class_id FROM customer WHERE c_nationkey = 3")
def children_nation(spark, d):
    return nav.children(W.geo(spark, d), "N3").select("class_id")


@register("siblings_nation", "SELECT 'N' || b.n_nationkey AS class_id FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey <> b.n_nationkey WHERE a.n_nationkey = 3")
def siblings_nation(spark, d):
    return nav.siblings(W.geo(spark, d), "N3").select("class_id")


@register("leaves_geo", f"SELECT class_id FROM ({_GEO}) WHERE class_id NOT IN (SELECT parent_id FROM ({_GEO}) WHERE parent_id IS NOT NULL)")
def leaves_geo(spark, d):
    return nav.leaves(W.geo(spark, d)).select("class_id")


@register("subtree_size", f"WITH g AS ({_GEO}) SELECT a.class_id, count(b.class_id) AS below FROM g a LEFT JOIN g b ON starts_with(b.path, a.path || '/') WHERE a.class_id NOT LIKE 'C%' GROUP BY a.class_id")
def subtree_size(spark, d):
    g = W.geo(spark, d).filter(~F.col("class_id").startswith("C"))
    return g.select("class_id", nav.subtree_size(F.col("pre"), F.col("post"), F.col("lev")).alias("below"))


@register("parents_geo", f"SELECT class_id, parent_id FROM ({_GEO})")
def parents_geo(spark, d):
    return nav.parents(W.geo(spark, d)).select("class_id", "parent_id")


@register("lca_pairs", """SELECT 'C' || a.c_custkey AS a, 'C' || b.c_custkey AS b,
    CASE WHEN x.n_nationkey = y.n_nationkey THEN 'N' || x.n_nationkey WHEN x.n_regionkey = y.n_regionkey THEN 'R' || x.n_regionkey ELSE 'W' END AS lca
  FROM customer a JOIN customer b ON b.c_custkey = a.c_custkey + 1 JOIN nation x ON a.c_nationkey = x.n_nationkey JOIN nation y ON b.c_nationkey = y.n_nationkey""")
def lca_pairs(spark, d):
    c = read_table(spark, d, "customer", "c_custkey")
    follow = c.select((F.col("c_custkey") - 1).alias("c_custkey"))
    p = c.join(follow, "c_custkey").select(F.concat(F.lit("C"), "c_custkey").alias("a"), F.concat(F.lit("C"), F.col("c_custkey") + 1).alias("b"))
    inner = W.geo(spark, d)
    return nav.lca(inner, p).select("a", "b", "lca")


# --- the worked example -------------------------------------------------------------------------------------------

_V1 = [("A", 1, 7, 1), ("B", 2, 1, 2), ("C", 3, 4, 2), ("D", 4, 2, 3), ("E", 5, 3, 3), ("F", 6, 6, 2), ("G", 7, 5, 3)]
_V2 = [("A", 1, 8, 1), ("B", 2, 1, 2), ("C", 3, 4, 2), ("D", 4, 2, 3), ("E", 5, 3, 3), ("F", 6, 7, 2), ("G", 7, 5, 3), ("H", 8, 6, 3)]
_V3 = [("A", 1, 9, 1), ("B", 2, 1, 2), ("C", 4, 4, 3), ("D", 5, 2, 4), ("E", 6, 3, 4), ("F", 7, 8, 2), ("G", 8, 6, 3), ("H", 9, 7, 3), ("I", 3, 5, 2)]
_V4 = [("A", 1, 8, 1), ("C", 3, 3, 3), ("D", 4, 1, 4), ("E", 5, 2, 4), ("F", 6, 7, 2), ("G", 7, 5, 3), ("H", 8, 6, 3), ("I", 2, 4, 2)]
_DAYS = ["2000-01-01", "2001-01-01", "2002-01-01", "2003-01-01", "9999-12-31"]
_CODE = "class_id, pre, post, lev"


def _history_rows(upto: int) -> list[tuple]:
    """The relation after ``upto`` changes, from the versions written out: equal rows of following versions are one."""
    open_, out = {}, []
    for k, version in enumerate((_V1, _V2, _V3, _V4)[: upto + 1]):
        now = {r[0]: r for r in version}
        for c, (row, since) in list(open_.items()):
            if now.get(c) != row:
                out.append((*row, since, _DAYS[k]))
                del open_[c]
        for c, row in now.items():
            open_.setdefault(c, (row, _DAYS[k]))
    return out + [(*row, since, _DAYS[4]) for row, since in open_.values()]


def _example_codes(rows: list[tuple]) -> str:
    return f"SELECT class_id, CAST(pre AS BIGINT) AS pre, CAST(post AS BIGINT) AS post, lev FROM ({literal(_CODE, rows)})"


for _name, _op, _target, _new, _before, _rows in (
    ("ex_insert_under", "under", "F", "H", 0, _V2), ("ex_insert_over", "over", "C", "I", 1, _V3), ("ex_delete", "delete", "B", None, 2, _V4),
    ("root_insert_over", "over", "A", "Z", 0, [("Z", 1, 8, 1)] + [(c, p + 1, q, l + 1) for c, p, q, l in _V1]),
):
    register(_name, _example_codes(_rows))(lambda spark, d, o=_op, t=_target, n=_new, b=_before: codes(evolve.change(history.current(W.example_history(spark, b)), o, t, n)))


@register("delete_leaf", coded_sql(f"SELECT * FROM ({_GEO}) WHERE class_id <> 'C7'"))
def delete_leaf(spark, d):
    """A customer goes from the customers' hierarchy."""
    return codes(evolve.change(history.current(history.load_initial(W.geo(spark, d), W.START)), "delete", "C7", None))


@register("root_delete", _example_codes([("B", 1, 1, 1)]))
def root_delete(spark, d):
    """A root with one child goes, and the child is the root."""
    pair = spark.createDataFrame([("A", None, "a"), ("B", "A", "b")], "class_id string, parent_id string, sort_key string")
    return codes(evolve.delete_node(encode.encode_tree(pair, "onto"), "A"))


#: Two changes of the customers' hierarchy like those of the example, each applied by itself to the stored history before.
_STEPS = [("under", "N3", "H", W.T1), ("over", "R1", "I", W.T2)]
for _k in range(3):
    _made = " UNION ALL ".join(f"SELECT {n} AS seq, '{op}' AS op, '{target}' AS target, '{new}' AS new_id, TIMESTAMP '{at}' AS tm" for n, (op, target, new, at) in enumerate(_STEPS[:_k], 1))
    register(f"ex_history_t{_k + 1}", O.history(_GEO, _made or "SELECT 0 AS seq, '' AS op, '' AS target, '' AS new_id, TIMESTAMP '2000-01-01' AS tm WHERE false") + f" SELECT class_id, pre, post, {_DATED} FROM hist")(
        lambda spark, d, k=_k: dated(W.stepped_history(spark, d, _STEPS[:k]))
    )

register("ex_history_t4", f"SELECT class_id, CAST(pre AS BIGINT) AS pre, CAST(post AS BIGINT) AS post, lev, valid_from, valid_to FROM ({literal(_CODE + ', valid_from, valid_to', _history_rows(3))})")(lambda spark, d: dated(W.example_history(spark)))


@register("ex_replay", ORACLES["ex_history_t4"])
def ex_replay(spark, d):
    return dated(history.replay(history.load_initial(W.example_tree(spark), W.T0), W.example_log(spark)))


@register("ex_snapshots", "SELECT as_of, class_id, CAST(pre AS BIGINT) AS pre, CAST(post AS BIGINT) AS post, lev FROM (" + literal("as_of, " + _CODE, [(t, *r) for t, v in zip(_DAYS, (_V1, _V2, _V3, _V4)) for r in v]) + ")")
def ex_snapshots(spark, d):
    tree = W.example_history(spark)
    out = None
    for t in _DAYS[:4]:
        one = codes(history.snapshot(tree, t)).select(F.lit(t).alias("as_of"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@register("ex_pattern_all", "SELECT cx, cy, CAST(pre_lo AS BIGINT) AS pre_lo, CAST(pre_hi AS BIGINT) AS pre_hi, CAST(post_lo AS BIGINT) AS post_lo, CAST(post_hi AS BIGINT) AS post_hi, valid_from, valid_to FROM ("
          + literal("cx, cy, pre_lo, pre_hi, post_lo, post_hi, valid_from, valid_to", [("D", "A", 1, 4, 2, 7, _DAYS[0], _DAYS[1]), ("D", "A", 1, 4, 2, 8, _DAYS[1], _DAYS[2]), ("D", "I", 3, 5, 2, 5, _DAYS[2], _DAYS[3]), ("D", "I", 2, 4, 1, 4, _DAYS[3], _DAYS[4])]) + ")")
def ex_pattern_all(spark, d):
    r = pattern.resolve_all(W.example_history(spark), "D:2")
    return r.select("cx", "cy", "pre_lo", "pre_hi", "post_lo", "post_hi", day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("depth_clamp", literal("pattern, cy", [("D:0", "D"), ("D:1", "C"), ("D:2", "I"), ("D:3", "A"), ("D:9", "A"), ("D", "A")]))
def depth_clamp(spark, d):
    """Depth 0 is the class itself; beyond the root, or without depth, the root; a class that is gone has no region."""
    tree, out = W.example_history(spark), None
    for p in ("D:0", "D:1", "D:2", "D:3", "D:9", "D", "B:1"):
        one = pattern.resolve(tree, p, "2003-06-01").select("pattern", "cy")
        out = one if out is None else out.unionByName(one)
    return out


@register("ex_inheritance", f"""SELECT c_custkey AS resource_id, elem_id, version, replace(classes, '#', 'C' || c_custkey) AS classes, valid_from, valid_to FROM customer,
  ({literal("elem_id, version, classes, valid_from, valid_to", [("handbook", 1, "B", _DAYS[1], _DAYS[2]), ("handbook", 2, "#", _DAYS[2], _DAYS[4]), ("handbook/annex", 1, "#,G", _DAYS[2], _DAYS[4])])})""")
def ex_inheritance(spark, d):
    """The example's handbook for each customer, its second edition for the customer's class."""
    e = W.effective(W.customer_handbooks(spark, d))
    return e.select("resource_id", "elem_id", "version", F.array_join(F.sort_array("classes"), ",").alias("classes"), day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("ex_plane", "SELECT elem_id, version, class_id, CAST(pre AS BIGINT) AS pre, CAST(post AS BIGINT) AS post, inside, valid_from FROM (" + literal("elem_id, version, class_id, pre, post, inside, valid_from", [
    ("handbook", 1, "B", 2, 1, False, _DAYS[1]), ("handbook", 2, "C", 4, 4, True, _DAYS[2]), ("handbook", 2, "C", 3, 3, True, _DAYS[3]), ("handbook/annex", 1, "C", 4, 4, True, _DAYS[2]),
    ("handbook/annex", 1, "C", 3, 3, True, _DAYS[3]), ("handbook/annex", 1, "G", 8, 6, False, _DAYS[2]), ("handbook/annex", 1, "G", 7, 5, False, _DAYS[3])]) + ")")
def ex_plane(spark, d):
    p = query.plane(W.example_index(spark), W.example_history(spark), "D:2")
    return p.select("elem_id", "version", "class_id", "pre", "post", "inside", day("valid_from").alias("valid_from"))


@register("ex_personalize", literal("as_of, elem_id, version", [(t, e, v) for t in ("2002-01-01", "2002-07-01", "2003-01-01", "2004-01-01") for e, v in (("handbook", 2), ("handbook/annex", 1))]))
def ex_personalize(spark, d):
    """At boundaries and between: nothing before the second version, then it and its part."""
    tree, index, out = W.example_history(spark), W.example_index(spark), None
    for t in ("2000-01-01", "2000-07-01", "2001-01-01", "2001-12-31", "2002-01-01", "2002-07-01", "2003-01-01", "2004-01-01"):
        one = query.personalize(index, tree, "D:2", t, mode="region").select(F.lit(t).alias("as_of"), "elem_id", "version")
        out = one if out is None else out.unionByName(one)
    return out


# --- histories of logs --------------------------------------------------------------------------------------------


@register("history_events_small", history_sql(_SMALL, nations=True) + f" SELECT class_id, pre, post, {_DATED} FROM hist")
def history_events_small(spark, d):
    return dated(W.small_history(spark, d))


@register("history_events_geo", history_sql(_GEO) + f" SELECT class_id, pre, post, {_DATED} FROM hist")
def history_events_geo(spark, d):
    return dated(W.geo_replay(spark, d))


def retro_history_sql(extra: str = "") -> str:
    return O.retro(O.SMALL, True, extra)


def _retro(spark: SparkSession, d: str, log: DataFrame | None = None) -> DataFrame:
    return W.retro_history(spark, d, log, only_nations=True)


@register("history_retro", retro_history_sql() + f" SELECT class_id, pre, post, {_DATED} FROM hist")
def history_retro(spark, d):
    return dated(_retro(spark, d))


@register("snapshot_geo", history_sql(_GEO) + f" SELECT class_id, pre, post, CAST(lev AS INTEGER) AS lev FROM hist WHERE vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < vt")
def snapshot_geo(spark, d):
    return codes(history.snapshot(W.geo_history(spark, d, AT), AT))


@register("current_geo", history_sql(_GEO) + " SELECT class_id, pre, post, CAST(lev AS INTEGER) AS lev FROM rows_of WHERE i = (SELECT max(i) FROM ver)")
def current_geo(spark, d):
    return codes(layout.read_current(spark, W.geo_path(spark, d)))


@register("versions_geo", history_sql(_GEO) + """, pts AS (SELECT DISTINCT vf AS t FROM hist UNION SELECT DISTINCT vt FROM hist)
  SELECT strftime(t, '%Y-%m-%d') AS valid_from, strftime(n, '%Y-%m-%d') AS valid_to FROM (SELECT t, lead(t) OVER (ORDER BY t) AS n FROM pts) WHERE n IS NOT NULL""")
def versions_geo(spark, d):
    return history.versions(W.geo_history(spark, d)).select(day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("diff_geo", history_sql(_GEO) + f""", a AS (SELECT * FROM hist WHERE vf <= TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-01-01' < vt), b AS (SELECT * FROM hist WHERE vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < vt)
  SELECT coalesce(a.class_id, b.class_id) AS class_id, CASE WHEN a.class_id IS NULL THEN 'added' WHEN b.class_id IS NULL THEN 'removed' ELSE 'recoded' END AS change
  FROM a FULL JOIN b ON a.class_id = b.class_id WHERE a.class_id IS NULL OR b.class_id IS NULL OR (a.pre, a.post, a.lev) <> (b.pre, b.post, b.lev)""")
def diff_geo(spark, d):
    return history.diff(W.geo_history(spark, d), "1996-01-01", AT).select("class_id", "change")


@register("sharing", history_sql(_GEO) + ", p AS (SELECT vf AS tm FROM hist UNION SELECT vt FROM hist) SELECT (SELECT count(*) FROM ver WHERE tm IN (SELECT tm FROM p)) AS versions, (SELECT count(*) FROM hist) AS shared_rows, (SELECT count(*) FROM rows_of WHERE tm IN (SELECT tm FROM p)) AS copied_rows")
def sharing(spark, d):
    return cost.sharing(W.geo_history(spark, d))


@register("classify_overlap", history_sql(_GEO) + f" SELECT CASE WHEN vt <= TIMESTAMP '{AT}' THEN 'untouched' WHEN vf >= TIMESTAMP '{AT}' THEN 'covered' ELSE 'cut' END AS overlap, count(*) AS n FROM hist GROUP BY 1")
def classify_overlap(spark, d):
    return history.classify_overlap(W.geo_history(spark, d), AT).groupBy("overlap").agg(F.count(F.lit(1)).alias("n"))


@register("violations_geo", "SELECT '' AS rule, '' AS class_id WHERE false")
def violations_geo(spark, d):
    return history.violations(W.forest_history(spark, d)).select("rule", "class_id")


@register("bitemporal_asof", retro_history_sql("WHERE seq <= (SELECT median(seq) FROM (" + O.log("geo", True, True) + "))") + f" SELECT class_id, pre, post, {_DATED} FROM hist")
def bitemporal_asof(spark, d):
    """What was believed before the second half of the log came in, asked after it did."""
    log = W.log(spark, d, only_nations=True, shifted=True)
    half = log.agg(F.median("seq")).first()[0] or 0
    bt = bitemporal.begin(_retro(spark, d, log.filter(F.col("seq") <= half)), "2024-01-15")
    bt = bitemporal.record(bt, _retro(spark, d, log), "2024-01-30")
    return dated(bitemporal.known(bt, "2024-01-20"))


# --- patterns and queries -----------------------------------------------------------------------------------------

@register("pattern_nation_all", history_sql(_GEO) + """, x AS (SELECT * FROM rows_of WHERE class_id = 'N3'),
  r AS (SELECT x.i, x.tm, x.nxt, x.pre AS pre_hi, x.post AS post_lo, y.class_id AS cy, y.pre AS pre_lo, y.post AS post_hi FROM x JOIN rows_of y ON y.i = x.i AND starts_with(x.path || '/', y.path || '/') AND y.lev = greatest(x.lev - 1, 1)),
  g AS (SELECT *, i - row_number() OVER (PARTITION BY cy, pre_lo, pre_hi, post_lo, post_hi ORDER BY i) AS g FROM r)
  SELECT cy, pre_lo, pre_hi, post_lo, post_hi, strftime(min(tm), '%Y-%m-%d') AS valid_from, strftime(max(nxt), '%Y-%m-%d') AS valid_to FROM g GROUP BY cy, pre_lo, pre_hi, post_lo, post_hi, g""")
def pattern_nation_all(spark, d):
    r = pattern.resolve_all(W.geo_history(spark, d), "geo/N3:1")
    r = timeline.coalesce(r.select("cy", "pre_lo", "pre_hi", "post_lo", "post_hi", "valid_from", "valid_to"), ["cy", "pre_lo", "pre_hi", "post_lo", "post_hi"])
    return r.withColumns({"valid_from": day("valid_from"), "valid_to": day("valid_to")})


@register("pattern_paths", on_path("C7") + " SELECT class_id, CAST(steps AS INTEGER) AS steps, strftime(vf, '%Y-%m-%d') AS valid_from, strftime(vt, '%Y-%m-%d') AS valid_to FROM path")
def pattern_paths(spark, d):
    p = pattern.to_pathset(W.geo_history(spark, d), "geo/C7")
    return p.select("class_id", "steps", day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("pattern_sweep", history_sql(_GEO) + f""", s AS (SELECT * FROM rows_of WHERE tm <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < nxt)
  SELECT x.class_id, CAST(d.depth AS INTEGER) AS depth, count(*) AS classes FROM s x JOIN s y ON starts_with(x.path || '/', y.path || '/'), (VALUES (0), (1), (2)) d(depth)
  WHERE x.class_id LIKE 'N%' AND x.lev - y.lev <= d.depth GROUP BY 1, 2""")
def pattern_sweep(spark, d):
    """All nations at three depths in one join: patterns are rows here."""
    snap = history.snapshot(W.geo_history(spark, d, AT), AT)
    x = snap.filter(F.col("class_id").startswith("N")).select(F.col("class_id").alias("cx"), F.col("pre").alias("p"), F.col("post").alias("q"), F.col("lev").alias("l"), F.explode(F.array(*map(F.lit, (0, 1, 2)))).alias("depth"))
    up = snap.join(F.broadcast(x), (F.col("pre") <= F.col("p")) & (F.col("post") >= F.col("q")) & (F.col("l") - F.col("lev") <= F.col("depth")))  # 75 patterns
    return up.groupBy(F.col("cx").alias("class_id"), "depth").agg(F.count(F.lit(1)).alias("classes"))


_QUALIFY = f"SELECT DISTINCT r.resource_id, CAST(r.version AS INTEGER) AS version, r.class_id AS matched FROM {_DOSSIER} r JOIN path p ON p.class_id = r.class_id AND p.vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < p.vt WHERE r.vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < r.vt AND r.vf < r.vt"


def _answers(df: DataFrame) -> DataFrame:
    return df.select("resource_id", F.col("version").cast("int").alias("version"), F.array_join("matched", ",").alias("matched"))


@register("personalize_region", on_path("N3", 1) + " " + _QUALIFY)
def personalize_region(spark, d):
    return _answers(query.personalize(W.dossier_index(spark, d), W.geo_history(spark, d, AT), "geo/N3:1", AT, mode="region"))


@register("personalize_paths", on_path("C7", 2) + " " + _QUALIFY)
def personalize_paths(spark, d):
    return _answers(query.personalize(W.dossier_index(spark, d), W.geo_history(spark, d, AT), "geo/C7:2", AT, mode="paths"))


@register("request_text", on_path("N3", 1) + " " + _QUALIFY)
def request_text(spark, d):
    return _answers(query.request(W.dossier_index(spark, d), W.geo_history(spark, d, AT), f"applicable geo/N3:1; valid {AT}"))


@register("personalize_interval", on_path("N3", 1) + f""", hit AS (SELECT r.resource_id, r.version, greatest(r.vf, p.vf, TIMESTAMP '1997-01-01') AS f, least(r.vt, p.vt, TIMESTAMP '1999-01-01') AS t FROM {_DOSSIER} r JOIN path p ON p.class_id = r.class_id WHERE r.vf < r.vt),
  m AS (SELECT *, CASE WHEN f <= max(t) OVER (PARTITION BY resource_id, version ORDER BY f, t ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS fresh FROM hit WHERE f < t),
  s AS (SELECT *, sum(fresh) OVER (PARTITION BY resource_id, version ORDER BY f, t ROWS UNBOUNDED PRECEDING) AS g FROM m)
  SELECT resource_id, CAST(version AS INTEGER) AS version, strftime(min(f), '%Y-%m-%d') AS valid_from, strftime(max(t), '%Y-%m-%d') AS valid_to FROM s GROUP BY resource_id, version, g""")
def personalize_interval(spark, d):
    r = query.personalize_interval(W.dossier_index(spark, d), W.geo_history(spark, d, "1997-01-01", "1999-01-01"), "geo/N3:1", "1997-01-01", "1999-01-01")
    return r.select("resource_id", F.col("version").cast("int").alias("version"), day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("temporal_ops", f"""WITH r AS (SELECT vf, vt, TIMESTAMP '1997-01-01' AS a, TIMESTAMP '1998-01-01' AS b FROM {_DOSSIER} WHERE vf < vt)
  SELECT CASE WHEN vt < a THEN 'before' WHEN vt = a THEN 'meets' WHEN vf = b THEN 'met_by' WHEN vf > b THEN 'after' WHEN vf = a AND vt = b THEN 'equals'
    WHEN vf = a THEN CASE WHEN vt < b THEN 'starts' ELSE 'started_by' END WHEN vt = b THEN CASE WHEN vf > a THEN 'finishes' ELSE 'finished_by' END
    WHEN vf > a AND vt < b THEN 'during' WHEN vf < a AND vt > b THEN 'contains' WHEN vf < a THEN 'overlaps' ELSE 'overlapped_by' END AS relation, count(*) AS n FROM r GROUP BY 1""")
def temporal_ops(spark, d):
    own = timeline.period()
    asked = (F.lit("1997-01-01").cast("timestamp_ntz"), F.lit("1998-01-01").cast("timestamp_ntz"))
    return W.dossiers(spark, d).groupBy(timeline.relation(own, asked).alias("relation")).agg(F.count(F.lit(1)).alias("n"))


# --- combinations -------------------------------------------------------------------------------------------------

_SHIP = """(SELECT DISTINCT resource_id, version, vf, vt, product, sup FROM (SELECT l_partkey AS resource_id, 'P' || l_partkey AS product, 'S' || l_suppkey AS sup, l_shipdate AS shipped FROM lineitem)
   JOIN (SELECT l_partkey, l_shipdate, row_number() OVER (PARTITION BY l_partkey ORDER BY l_shipdate) AS version, l_shipdate AS vf, lead(l_shipdate, 1, TIMESTAMP '9999-12-31') OVER (PARTITION BY l_partkey ORDER BY l_shipdate) AS vt
     FROM (SELECT DISTINCT l_partkey, l_shipdate FROM lineitem)) ON resource_id = l_partkey AND shipped = vf)"""


def _two(spark: SparkSession, d: str) -> DataFrame:
    """Products and suppliers as two hierarchies in one relation, stored."""
    tree = lambda: history.load_initial(W.products(spark, d).unionByName(W.suppliers(spark, d)), "1990-01-01")
    return layout.read_history(spark, store.kept(spark, d, "two-hierarchies", lambda path: layout.write_history(tree(), path)), "1996-06-01")


def _shipping(spark, d, expr, **how):
    return query.personalize(W.shipment_index(spark, d), _two(spark, d), expr, "1996-06-01", **how).select("resource_id", F.col("version").cast("int").alias("version"))


def _supplier_path(i: int) -> str:
    return f"""WITH r AS (SELECT * FROM {_SHIP} WHERE vf <= TIMESTAMP '1996-06-01' AND TIMESTAMP '1996-06-01' < vt),
      f AS (SELECT resource_id, version, bool_or(sup = 'S1') AS a, bool_or(sup = 'S2') AS b, bool_or(sup <> 'S1') AS na, bool_or(product IN ('P{i}', 'P{i + 1}')) AS p FROM r GROUP BY resource_id, version)"""


@register("nav_or", _supplier_path(1) + " SELECT resource_id, CAST(version AS INTEGER) AS version FROM f WHERE a OR b")
def nav_or(spark, d):
    return _shipping(spark, d, constraint.Or("sup/S1:0", "sup/S2:0"))


@register("nav_and", _supplier_path(1) + " SELECT resource_id, CAST(version AS INTEGER) AS version FROM f WHERE a AND NOT b")
def nav_and(spark, d):
    return _shipping(spark, d, constraint.And("sup/S1:0", constraint.Not("sup/S2:0")))


@register("nav_not", _supplier_path(1) + " SELECT resource_id, CAST(version AS INTEGER) AS version FROM f WHERE NOT a")
def nav_not(spark, d):
    return _shipping(spark, d, constraint.Not("sup/S1:3"))


@register("nav_not_any", _supplier_path(1) + " SELECT resource_id, CAST(version AS INTEGER) AS version FROM f WHERE na")
def nav_not_any(spark, d):
    return _shipping(spark, d, constraint.Not("sup/S1:3"), negation="any_outside")


@register("multi_ontology", _supplier_path(5) + " SELECT resource_id, CAST(version AS INTEGER) AS version FROM f WHERE p AND NOT (a OR b)")
def multi_ontology(spark, d):
    e = constraint.And(constraint.Or(constraint.Nav("P5", 0, "product"), constraint.Nav("P6", 0, "product")), constraint.Not(constraint.Or("sup/S1:0", "sup/S2:0")))
    return _shipping(spark, d, e, mode="region")


# --- text and nested resources ------------------------------------------------------------------------------------

_LINES = """(SELECT doc_id AS resource_id, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS k, unnest(string_split(text, chr(10))) AS content,
    TIMESTAMP '1995-01-01' + to_days(CAST(doc_id * 37 % 2400 AS INTEGER)) AS vf FROM documents WHERE text IS NOT NULL)"""


@register("text_personalize", on_path("N3", 1) + f""", l AS (SELECT *, CASE WHEN resource_id % 3 = 0 THEN TIMESTAMP '9999-12-31' ELSE vf + to_days(400) END AS vt FROM {_LINES}),
  c AS (SELECT resource_id, k, content, vf, vt, CASE k % 3 WHEN 2 THEN 'R' || (k % 5) ELSE 'N' || (resource_id % 25) END AS class_id FROM l
    UNION ALL SELECT resource_id, k, content, vf, vt, 'N' || ((resource_id + k) % 25) FROM l WHERE k % 3 = 1)
  SELECT DISTINCT resource_id, 'e' || k AS elem_id FROM c JOIN path p ON p.class_id = c.class_id AND p.vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < p.vt
  WHERE c.vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < c.vt AND contains(content, 'the')""")
def text_personalize(spark, d):
    lines = W.document_lines(spark, d)
    index = resources.index(lines, "geo")
    hit = query.personalize(index, W.geo_history(spark, d), "geo/N3:1", AT, elements=lines.select("resource_id", "elem_id", "version", "content"), want=query.TextConstraint(all_of=("the",)))
    return hit.select("resource_id", "elem_id")


@register("benchmark_text", "SELECT DISTINCT doc_id AS resource_id FROM documents, benchmark WHERE contains(documents.text, benchmark.text)")
def benchmark_text(spark, d):
    """Documents with a passage of the benchmark, word for word.

    A passage's third to fifth words stand whole in any text that holds it, so their hash joins passages and documents; what
    meets is compared as text. Passages of fewer words, which have no such anchor, are looked for in every text, one by one.
    """
    words = lambda c: F.split(c, r"\s+")
    b = read_table(spark, d, "benchmark", "item_id", "text").filter("text is not null").select("item_id", F.col("text").alias("p"), words("text").alias("w"))
    docs = read_table(spark, d, "documents", "doc_id", "text").filter("text is not null")
    anchors = b.filter(F.size("w") >= 6).select("item_id", F.xxhash64(F.slice("w", 3, 3)).alias("h"))
    runs = F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - 2, F.lit(1))), lambda k: F.xxhash64(F.slice("w", k, 3)))
    met = docs.select("doc_id", words("text").alias("w")).select("doc_id", F.explode(F.array_distinct(runs)).alias("h")).join(anchors, "h").select("doc_id", "item_id").distinct()
    long = met.join(docs, "doc_id").join(b.select("item_id", "p"), "item_id").filter(F.contains("text", F.col("p"))).select("doc_id")
    short = [r["p"] for r in b.filter(F.size("w") < 6).select("p").distinct().toLocalIterator()]
    test = F.lit(False)
    for p in short:
        test |= F.contains("text", F.lit(p))
    found = long.unionByName(docs.filter(test).select("doc_id")) if short else long
    return found.select(F.col("doc_id").alias("resource_id")).distinct()


@register("inherit_turns", """WITH c AS (SELECT * FROM """ + O.TURNS + """)
  SELECT conv_id AS resource_id, 't' || turn AS elem_id, CASE role WHEN 'system' THEN 'R' || (conv_id % 5) WHEN 'assistant' THEN
      CASE WHEN conv_id % 25 = (conv_id + turn) % 25 THEN 'N' || (conv_id % 25) ELSE array_to_string(list_sort(['N' || (conv_id % 25), 'N' || ((conv_id + turn) % 25)]), ',') END ELSE 'N' || (conv_id % 25) END AS classes,
    strftime(TIMESTAMP '1995-01-01' + to_days(CAST(conv_id * 37 % 2400 AS INTEGER)), '%Y-%m-%d') AS valid_from FROM c""")
def inherit_turns(spark, d):
    e = resources.inherited(W.turns(spark, d)).filter("tag = 'turn'")
    return e.select("resource_id", "elem_id", F.array_join(F.sort_array("classes"), ",").alias("classes"), day("valid_from").alias("valid_from"))


@register("assemble_conv", f"""SELECT conv_id AS resource_id, count(*) + 1 AS n, '1conv,' || string_agg('2t' || turn, ',' ORDER BY turn) AS elements, CAST(sum(coalesce(length(text), 0)) AS BIGINT) AS chars FROM {O.TURNS} GROUP BY conv_id""")
def assemble_conv(spark, d):
    a = resources.assemble(resources.inherited(W.turns(spark, d)))
    told = F.array_join(F.transform("elements", lambda x: F.concat(x["elem_lev"].cast("string"), x["elem_id"])), ",")
    chars = F.aggregate("elements", F.lit(0).cast("bigint"), lambda n, x: n + F.coalesce(F.length(x["content"]), F.lit(0)))
    return a.select("resource_id", F.size("elements").cast("bigint").alias("n"), told.alias("elements"), chars.alias("chars"))


@register("html_elements")
def html_elements(spark, d):
    return resources.parse_html(read_table(spark, d, "pages", "page_id", "html"), "page_id", "html").select("resource_id", "elem_id", "parent_elem", "elem_pre", "elem_post", "elem_lev", "path")


@register("twig_article_p")
def twig_article_p(spark, d):
    return twig.match(resources.parse_html(read_table(spark, d, "pages", "page_id", "html"), "page_id", "html"), "body[nav//a]//article//p")


@register("structural_nav_a")
def structural_nav_a(spark, d):
    return twig.structural_join(resources.parse_html(read_table(spark, d, "pages", "page_id", "html"), "page_id", "html"), "nav", "a")


@register("text_path")
def text_path(spark, d):
    e = resources.parse_html(read_table(spark, d, "pages", "page_id", "html"), "page_id", "html")
    return query.text(e, query.TextConstraint(path="//article//p", none_of=("cookie",))).select("resource_id", "elem_id", "path")


# --- baselines and measures ---------------------------------------------------------------------------------------


@register("direct_code_propagation", history_sql(_GEO) + f""", refs AS (SELECT class_id, count(*) AS refs FROM {_DOSSIER} WHERE vf < vt GROUP BY class_id),
  sc AS (SELECT k, class_id, row_number() OVER (PARTITION BY k ORDER BY path) AS pre FROM st),
  ch AS (SELECT a.k + 1 AS k, a.class_id FROM sc a JOIN sc b ON b.k = a.k + 1 AND b.class_id = a.class_id AND b.pre <> a.pre),
  n AS (SELECT g.op, ch.k, count(*) AS moved, coalesce(sum(refs), 0) AS direct FROM ch JOIN log g ON g.k = ch.k LEFT JOIN refs USING (class_id) GROUP BY g.op, ch.k)
  SELECT op, count(*) AS changes, CAST(sum(moved) AS BIGINT) AS classes_moved, CAST(sum(direct) AS BIGINT) AS direct_rows, CAST(0 AS BIGINT) AS indirect_rows FROM n GROUP BY op""")
def direct_code_propagation(spark, d):
    base = history.load_initial(W.geo(spark, d), W.START)
    return cost.propagation(W.dossier_index(spark, d), base, W.log(spark, d))


@register("consolidated_error", history_sql(_GEO) + f""", lastv AS (SELECT max(i) AS m FROM ver),
  now AS (SELECT r.class_id FROM rows_of r JOIN lastv ON r.i = m JOIN rows_of x ON x.i = m AND x.class_id = 'C7' AND starts_with(x.path || '/', r.path || '/')),
  past AS (SELECT r.class_id FROM rows_of x JOIN rows_of r ON r.i = x.i AND starts_with(x.path || '/', r.path || '/') WHERE x.class_id = 'C7' AND x.tm <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < x.nxt),
  v AS (SELECT resource_id, version, class_id IN (SELECT class_id FROM past) AS a, class_id IN (SELECT class_id FROM now) AS b FROM {_DOSSIER} WHERE vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < vt)
  SELECT *, CASE WHEN tp + fp = 0 THEN 1.0 ELSE round(tp / (tp + fp), 6) END AS precision, CASE WHEN tp + fn = 0 THEN 1.0 ELSE round(tp / (tp + fn), 6) END AS recall FROM
  (SELECT count(*) FILTER (a AND b) AS tp, count(*) FILTER (b AND NOT a) AS fp, count(*) FILTER (a AND NOT b) AS fn FROM v)""")
def consolidated_error(spark, d):
    tree, index = W.geo_history(spark, d), W.dossier_index(spark, d)
    return cost.consistency(query.personalize(index, tree, "geo/C7", AT), baseline.consolidated_only(index, tree, "geo/C7", AT), query.KEY)


@register("depth_curve", on_path("C7") + f""", v AS (SELECT r.resource_id, r.version, min(steps) AS steps FROM {_DOSSIER} r JOIN path p ON p.class_id = r.class_id AND p.vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < p.vt
    WHERE r.vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < r.vt GROUP BY 1, 2)
  SELECT CAST(d AS INTEGER) AS depth, (SELECT count(*) FROM v WHERE d < 0 OR steps <= d) AS answers FROM (VALUES (0), (1), (2), (-1)) t(d)""")
def depth_curve(spark, d):
    return cost.depth_curve(W.dossier_index(spark, d), W.geo_history(spark, d, AT), "C7", AT)


@register("history_growth", history_sql(_GEO) + """, f AS (SELECT vf, count(*) AS fresh FROM hist GROUP BY vf), c AS (SELECT i, tm, count(*) AS n FROM rows_of WHERE tm IN (SELECT vf FROM hist UNION SELECT vt FROM hist) GROUP BY i, tm)
  SELECT strftime(tm, '%Y-%m-%d') AS valid_from, CAST(sum(coalesce(fresh, 0)) OVER (ORDER BY tm) AS BIGINT) AS shared_rows, CAST(sum(n) OVER (ORDER BY tm) AS BIGINT) AS copied_rows FROM c LEFT JOIN f ON f.vf = c.tm""")
def history_growth(spark, d):
    g = cost.history_growth(W.geo_history(spark, d))
    return g.select(day("valid_from").alias("valid_from"), "shared_rows", "copied_rows")


@register("walk_ancestors", ORACLES["ancestors_customer"])
def walk_ancestors(spark, d):
    return baseline.walk_ancestors(nav.parents(W.geo(spark, d)), "C7")


@register("static_single_version", f"SELECT resource_id, CAST(version AS INTEGER) AS version FROM {_DOSSIER} WHERE vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < vt AND (class_id = 'N3' OR class_id = 'R' || (SELECT n_regionkey FROM nation WHERE n_nationkey = 3))")
def static_single_version(spark, d):
    return baseline.static(W.dossier_index(spark, d), W.geo(spark, d), "geo/N3:1", AT).select("resource_id", F.col("version").cast("int").alias("version"))


_QUARTERS = [f"{y}-{md}" for y in (1996, 1997) for md in ("03-31", "06-30", "09-30", "12-31")]


@register("past_dossier", on_path("C7") + f""", q(as_of, t) AS (VALUES {', '.join(f"('{t}', TIMESTAMP '{t}')" for t in _QUARTERS)}),
  hit AS (SELECT q.as_of, r.resource_id, r.version, bool_or(p.vf <= t AND t < p.vt) AS a, bool_or(p.vt = {O.END}) AS b FROM q JOIN ({_DOSSIER[1:-1]}) r ON r.vf <= t AND t < r.vt JOIN path p ON p.class_id = r.class_id GROUP BY 1, 2, 3),
  n AS (SELECT q.as_of, count(*) FILTER (a) AS "right", count(*) FILTER (b) AS other, count(*) FILTER (a AND b) AS tp, count(*) FILTER (b AND NOT a) AS fp, count(*) FILTER (a AND NOT b) AS fn FROM q LEFT JOIN hit USING (as_of) GROUP BY q.as_of)
  SELECT *, CASE WHEN tp + fp = 0 THEN 1.0 ELSE round(tp / (tp + fp), 6) END AS precision, CASE WHEN tp + fn = 0 THEN 1.0 ELSE round(tp / (tp + fn), 6) END AS recall FROM n""")
def past_dossier(spark, d):
    """One question asked at eight quarter ends, in the hierarchy of each and, beside it, in today's."""
    return cost.consistency_over(W.dossier_index(spark, d), W.geo_history(spark, d), "geo/C7", _QUARTERS)


# --- analytic operators -------------------------------------------------------------------------------------------


@register("subtree_sum", f"""WITH g AS ({_GEO}), f AS (SELECT 'C' || o_custkey AS class_id, sum(CAST(o_totalprice AS DECIMAL(18, 2))) AS own FROM orders GROUP BY 1)
  SELECT a.class_id, CAST(coalesce(sum(own), 0) AS DOUBLE) AS total FROM g a LEFT JOIN g b ON b.path = a.path OR starts_with(b.path, a.path || '/') LEFT JOIN f ON f.class_id = b.class_id WHERE a.class_id NOT LIKE 'C%' GROUP BY a.class_id""")
def subtree_sum(spark, d):
    facts = read_table(spark, d, "orders", "o_custkey", "o_totalprice").select(F.concat(F.lit("C"), "o_custkey").alias("class_id"), F.col("o_totalprice").cast("decimal(18,2)").alias("m"))
    return ops.subtree_sum(facts, W.geo(spark, d), "m").filter(~F.col("class_id").startswith("C")).select("class_id", F.col("total").cast("double").alias("total"))


@register("rollup_levels", """SELECT CAST(n_regionkey AS INTEGER) AS region, CAST(n_nationkey AS INTEGER) AS nation, CAST(sum(CAST(c_acctbal AS DECIMAL(18, 2))) AS DOUBLE) AS total, count(*) AS n
  FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)""")
def rollup_levels(spark, d):
    c = read_table(spark, d, "customer", "c_nationkey", "c_acctbal").join(F.broadcast(read_table(spark, d, "nation", "n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations
    r = ops.rollup_levels(c.select(F.col("n_regionkey").alias("region"), F.col("n_nationkey").alias("nation"), F.col("c_acctbal").cast("decimal(18,2)").alias("m")), ["region", "nation"], "m")
    return r.withColumn("total", F.col("total").cast("double"))


@register("cube_level_year", history_sql(_GEO) + " SELECT CAST(lev AS INTEGER) AS lev, CAST(year(vf) AS INTEGER) AS year, count(*) AS n FROM hist GROUP BY CUBE (lev, year(vf))")
def cube_level_year(spark, d):
    return ops.cube_level_year(W.geo_history(spark, d))


@register("topk_per_class", """SELECT o_custkey, o_orderkey, CAST(rank AS INTEGER) AS rank FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rank FROM orders) WHERE rank <= 3""")
def topk_per_class(spark, d):
    o = read_table(spark, d, "orders", "o_custkey", "o_orderkey", "o_totalprice")
    return ops.topk_per_class(o, "o_custkey", [F.col("o_totalprice").desc(), "o_orderkey"], 3).select("o_custkey", "o_orderkey", "rank")


@register("asof_class", history_sql(_GEO) + " SELECT o_orderkey, h.pre, h.post FROM orders LEFT JOIN hist h ON h.class_id = 'C' || o_custkey AND h.vf <= o_orderdate AND o_orderdate < h.vt")
def asof_class(spark, d):
    """For each order the codes of its customer's class on the day of the order."""
    o = read_table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate").withColumn("class_id", F.concat(F.lit("C"), "o_custkey"))
    return timeline.asof_join(o, W.geo_history(spark, d), ["class_id"], "o_orderdate", ["pre", "post"]).select("o_orderkey", "pre", "post")


@register("overlap_join", history_sql(_GEO) + f""" SELECT r.resource_id, CAST(r.version AS INTEGER) AS version, h.pre, strftime(greatest(r.vf, h.vf), '%Y-%m-%d') AS valid_from, strftime(least(r.vt, h.vt), '%Y-%m-%d') AS valid_to
  FROM {_DOSSIER} r JOIN hist h ON h.class_id = r.class_id AND h.vf < r.vt AND r.vf < h.vt WHERE r.vf < r.vt""")
def overlap_join(spark, d):
    a = W.dossier_index(spark, d).select("resource_id", "version", "class_id", "valid_from", "valid_to")
    j = timeline.overlap_join(a, W.geo_history(spark, d).select("class_id", "pre", "valid_from", "valid_to"), ["class_id"])
    return j.select(F.col("a_resource_id").alias("resource_id"), F.col("a_version").cast("int").alias("version"), F.col("b_pre").alias("pre"), day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("change_windows", """SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2""")
def change_windows(spark, d):
    e = read_table(spark, d, "events", "ts", "event_type")
    return e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(day("w.start").alias("start"), "event_type", "n")


@register("set_ops", history_sql(_GEO) + f""", a AS (SELECT class_id FROM hist WHERE vf <= TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-01-01' < vt), b AS (SELECT class_id FROM hist WHERE vf <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < vt)
  SELECT 'both' AS side, class_id FROM (SELECT class_id FROM a INTERSECT SELECT class_id FROM b) UNION ALL SELECT 'first', class_id FROM (SELECT class_id FROM a EXCEPT ALL SELECT class_id FROM b)""")
def set_ops(spark, d):
    tree = W.geo_history(spark, d)
    a, b = (history.snapshot(tree, t).select("class_id") for t in ("1996-01-01", AT))
    return ops.in_both(a, b).select(F.lit("both").alias("side"), "class_id").unionByName(ops.only_first(a, b).select(F.lit("first").alias("side"), "class_id"))


@register("pivot_versions", history_sql(_GEO) + """ SELECT class_id, max(CASE WHEN vf <= TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-01-01' < vt THEN pre END) AS "1996-01-01", max(CASE WHEN vf <= TIMESTAMP '1998-01-01' AND TIMESTAMP '1998-01-01' < vt THEN pre END) AS "1998-01-01"
  FROM hist GROUP BY class_id HAVING count(CASE WHEN (vf <= TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-01-01' < vt) OR (vf <= TIMESTAMP '1998-01-01' AND TIMESTAMP '1998-01-01' < vt) THEN 1 END) > 0""")
def pivot_versions(spark, d):
    return ops.pivot_versions(W.geo_history(spark, d), ["1996-01-01", "1998-01-01"])


@register("class_usage", f"SELECT class_id, count(*) AS refs, count(DISTINCT resource_id) AS resources FROM {_DOSSIER} WHERE vf < vt GROUP BY class_id")
def class_usage(spark, d):
    return ops.class_usage(W.dossier_index(spark, d))


_PARENTS = f"""s AS (SELECT 1 AS w, * FROM rows_of WHERE tm <= TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-01-01' < nxt UNION ALL SELECT 2, * FROM rows_of WHERE tm <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < nxt),
  up AS (SELECT s.w, s.class_id, b.class_id AS parent FROM s LEFT JOIN s b ON b.w = s.w AND b.lev = s.lev - 1 AND starts_with(s.path, b.path || '/'))"""


@register("moved_classes", history_sql(_GEO) + f""", {_PARENTS}
  SELECT x.class_id, x.parent AS before, y.parent AS after FROM up x JOIN up y ON x.class_id = y.class_id AND x.w = 1 AND y.w = 2 WHERE x.parent IS DISTINCT FROM y.parent""")
def moved_classes(spark, d):
    return ops.moved(W.geo_history(spark, d), "1996-01-01", AT).select("class_id", "before", "after")


@register("dag_reach", """WITH RECURSIVE e AS (SELECT DISTINCT 'T:' || p_type AS c, 'ALL' AS p FROM part UNION SELECT DISTINCT 'Z' || ((p_size - 1) // 10), 'ALL' FROM part UNION SELECT DISTINCT 'B:' || p_type || ':' || p_brand, 'T:' || p_type FROM part
    UNION SELECT 'P' || p_partkey, 'B:' || p_type || ':' || p_brand FROM part UNION SELECT 'P' || p_partkey, 'Z' || ((p_size - 1) // 10) FROM part),
  r AS (SELECT c FROM e WHERE p = 'Z1' UNION SELECT e.c FROM r JOIN e ON e.p = r.c) SELECT c AS class_id FROM r""")
def dag_reach(spark, d):
    return dag.reachable(dag.encode_dag(W.part_dag(spark, d), "product"), "Z1").select("class_id")


@register("dag_ancestors", """SELECT 'B:' || p_type || ':' || p_brand AS class_id, CAST(1 AS BIGINT) AS steps FROM part WHERE p_partkey = 5 UNION ALL SELECT 'Z' || ((p_size - 1) // 10), 1 FROM part WHERE p_partkey = 5
  UNION ALL SELECT 'T:' || p_type, 2 FROM part WHERE p_partkey = 5 UNION ALL SELECT 'ALL', 2""")
def dag_ancestors(spark, d):
    return dag.ancestors(dag.encode_dag(W.part_dag(spark, d), "product"), "P5").select("class_id", F.col("steps").cast("bigint").alias("steps"))


@register("vector_filtered_topk", """WITH q AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0), s AS (SELECT vec_id, round(list_cosine_similarity(CAST(embedding AS DOUBLE[]), CAST(q.e AS DOUBLE[])), 6) AS score FROM embeddings, q WHERE label % 5 = 1)
  SELECT vec_id, score FROM s ORDER BY score DESC, vec_id LIMIT 10""")
def vector_filtered_topk(spark, d):
    """Applicability first, then the nearest ten by cosine: a report of ten."""
    e = read_table(spark, d, "embeddings", "vec_id", "embedding", "label")
    asked = (e.filter("vec_id = 0").select("embedding").first() or [[]])[0]  # one row
    q = F.array(*[F.lit(float(x)) for x in asked])
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    some = e.filter(F.col("label") % 5 == 1)
    score = dot(F.col("embedding"), q) / F.sqrt(dot(F.col("embedding"), F.col("embedding"))) / F.sqrt(dot(q, q))
    return some.select("vec_id", F.round(score, 6).alias("score")).orderBy(F.col("score").desc(), "vec_id").limit(10)


# --- more of the baselines and variants ---------------------------------------------------------------------------


@register("ex_loop", ORACLES["ex_history_t4"])
def ex_loop(spark, d):
    """The example log change by change, a job each."""
    return dated(baseline.one_by_one(history.load_initial(W.example_tree(spark), W.T0), W.example_log(spark)))


@register("version_copies", history_sql(_GEO) + " SELECT strftime(tm, '%Y-%m-%d') AS valid_from, count(*) AS classes FROM rows_of WHERE tm IN (SELECT vf FROM hist UNION SELECT vt FROM hist) GROUP BY tm")
def version_copies(spark, d):
    return baseline.version_copies(W.geo_history(spark, d)).select(day("valid_from").alias("valid_from"), "classes")


@register("resolve_at", history_sql(_GEO) + f""", s AS (SELECT * FROM rows_of WHERE tm <= TIMESTAMP '{AT}' AND TIMESTAMP '{AT}' < nxt)
  SELECT y.class_id AS cy, y.pre AS pre_lo, x.pre AS pre_hi, x.post AS post_lo, y.post AS post_hi FROM s x JOIN s y ON starts_with(x.path || '/', y.path || '/') AND y.lev = greatest(x.lev - 2, 1) WHERE x.class_id = 'C7'""")
def resolve_at(spark, d):
    return pattern.resolve(W.geo_history(spark, d), "geo/C7:2", AT).select("cy", "pre_lo", "pre_hi", "post_lo", "post_hi")


@register("rebase_example", _example_codes([("A", 1, 9, 1), ("C", 3, 3, 3), ("D", 4, 1, 4), ("E", 5, 2, 4), ("F", 6, 8, 2), ("G", 7, 5, 3), ("H", 8, 6, 3), ("I", 2, 4, 2), ("J", 9, 7, 3)]))
def rebase_example(spark, d):
    """A leaf added late, from before the second change on, with the later changes kept."""
    late = spark.createDataFrame([("onto", 9, "under", "F", "J", W.T1.replace(month=7))], W.LOG)
    return codes(history.current(history.rebase(history.load_initial(W.example_tree(spark), W.T0), W.example_log(spark), late)))


def _page_index(spark: SparkSession, d: str) -> DataFrame:
    """Pages as resources of one element each: known without opening a page."""
    start, end = W.document_period(F.col("page_id"))
    pages = read_table(spark, d, "pages", "page_id").select(F.col("page_id").alias("resource_id"), F.lit("page").alias("elem_id"), F.lit(1).alias("version"), F.array(F.concat(F.lit("N"), F.pmod("page_id", F.lit(25)))).alias("classes"), start.alias("valid_from"), end.alias("valid_to"))
    return resources.index(pages, "geo")


@register("twig_personalize")
def twig_personalize(spark, d):
    """Pages that are in force and applicable first; only these are parsed and matched."""
    hit = query.personalize(_page_index(spark, d), W.geo_history(spark, d, AT), "geo/N3:1", AT)
    return twig.holistic(read_table(spark, d, "pages", "page_id", "html"), "page_id", "html", hit, "article//p")


from . import variants  # noqa: E402, F401  (registers its queries here)
