"""More registered queries: several hierarchies in one relation, variants of changes, answers, measures, sources, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import nav, sqlfuncs, udfs
from ..operators import baseline, bitemporal, constraint, cost, dag, encode, evolve, history, ops, pattern, query, resources, twig
from ..schemas import UC_SQL
from ..sources import io
from ..sources.io import read_table
from ..sources.shared import shared_dir, staged
from ..streaming import stream
from . import oracles as O
from . import workloads as W
from .queries import _DAYS, _V1, _V2, _V4, AT, _example_codes, codes, dated, day, register

TIMES = ["1996-06-01", "1998-06-01", "2000-06-01", "2001-07-01"]


def _as_of(sql_alias: str, t: str) -> str:
    return f"{sql_alias}.tm <= {t} AND {t} < {sql_alias}.nxt"


# --- several hierarchies in one relation --------------------------------------------------------------------------

_AT = f"TIMESTAMP '{AT}'"


@register("history_forest", O.forest() + f" SELECT ontology, class_id, pre, post, {O.DATED} FROM all_hist")
def history_forest(spark, d):
    """Three hierarchies, one relation, one log: each change touches its own hierarchy only."""
    return W.forest_history(spark, d).select("ontology", "class_id", "pre", "post", F.col("lev").cast("int").alias("lev"), day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("children_forest", O.forest() + f" SELECT p.ontology, x.class_id FROM all_rows x JOIN all_rows p ON p.ontology = x.ontology AND p.i = x.i AND p.class_id = 'N3' AND x.lev = p.lev + 1 AND starts_with(x.path, p.path || '/') WHERE {_as_of('x', _AT)}")
def children_forest(spark, d):
    """The children of a class that two hierarchies hold, in each."""
    return nav.children(history.snapshot(W.forest_history(spark, d, AT), AT), "N3").select("ontology", "class_id")


@register("diff_forest", O.forest() + """, a AS (SELECT * FROM all_rows WHERE tm <= TIMESTAMP '1996-01-01' AND TIMESTAMP '1996-01-01' < nxt), b AS (SELECT * FROM all_rows WHERE tm <= %s AND %s < nxt),
  up AS (SELECT 1 AS w, x.ontology, x.class_id, p.class_id AS parent FROM a x JOIN a p ON p.ontology = x.ontology AND p.lev = x.lev - 1 AND starts_with(x.path, p.path || '/')
    UNION ALL SELECT 2, x.ontology, x.class_id, p.class_id FROM b x JOIN b p ON p.ontology = x.ontology AND p.lev = x.lev - 1 AND starts_with(x.path, p.path || '/'))
  SELECT ontology, class_id, CASE WHEN a.pre IS NULL THEN 'added' WHEN b.pre IS NULL THEN 'removed' WHEN u.parent IS DISTINCT FROM v.parent THEN 'moved' ELSE 'recoded' END AS change
  FROM a FULL JOIN b USING (ontology, class_id) LEFT JOIN (SELECT * FROM up WHERE w = 1) u USING (ontology, class_id) LEFT JOIN (SELECT * FROM up WHERE w = 2) v USING (ontology, class_id)
  WHERE a.pre IS NULL OR b.pre IS NULL OR u.parent IS DISTINCT FROM v.parent OR (a.pre, a.post, a.lev) <> (b.pre, b.post, b.lev)""" % (_AT, _AT))
def diff_forest(spark, d):
    """What differs between two times, in each hierarchy; a class with another parent has moved."""
    return history.diff(W.forest_history(spark, d), "1996-01-01", AT, moves=True)


@register("lca_forest", O.forest() + f""", s AS (SELECT * FROM all_rows x WHERE {_as_of('x', _AT)}),
  p AS (SELECT x.ontology, x.class_id AS a, y.class_id AS b, x.path AS pa, y.path AS pb FROM s x JOIN s y ON y.ontology = x.ontology AND y.pre = x.pre + 1),
  m AS (SELECT p.ontology, a, b, c.class_id, c.lev FROM p JOIN s c ON c.ontology = p.ontology AND starts_with(pa || '/', c.path || '/') AND starts_with(pb || '/', c.path || '/'))
  SELECT ontology, a, b, arg_max(class_id, lev) AS lca FROM m GROUP BY ontology, a, b""")
def lca_forest(spark, d):
    """The nearest class above both of any two neighbours in preorder, in each hierarchy."""
    snap = staged(history.snapshot(W.forest_history(spark, d, AT), AT), "snapshot")
    after = snap.select("ontology", (F.col("pre") - 1).alias("pre"), F.col("class_id").alias("b"))
    return nav.lca(snap, snap.join(after, ["ontology", "pre"]).select("ontology", F.col("class_id").alias("a"), "b"))


@register("lookup_codes", O.forest() + f""", d AS (SELECT DISTINCT 'geo' AS ontology, class_id FROM {O.DOSSIER} WHERE vf < vt UNION SELECT DISTINCT 'product', product FROM {O.SHIP} UNION SELECT DISTINCT 'sup', sup FROM {O.SHIP})
  SELECT ontology, class_id, pre, post, CAST(lev AS INTEGER) AS lev FROM d JOIN (SELECT * FROM all_rows x WHERE {_as_of('x', _AT)}) USING (ontology, class_id)""")
def lookup_codes(spark, d):
    """The codes at one time of all classes that resources refer to."""
    ids = W.dossier_index(spark, d).select("ontology", "class_id").unionByName(W.shipment_index(spark, d).select("ontology", "class_id")).distinct()
    return history.lookup(W.forest_history(spark, d, AT), ids, AT)


@register("subtree_sum_forest", O.forest() + f""", s AS (SELECT * FROM all_rows x WHERE ontology <> 'product' AND {_as_of('x', _AT)}),
  f AS (SELECT 'geo' AS ontology, 'C' || o_custkey AS class_id, count(*) AS n FROM orders GROUP BY 2 UNION ALL SELECT 'sup', 'S' || l_suppkey, count(*) FROM lineitem GROUP BY 2)
  SELECT a.ontology, a.class_id, CAST(coalesce(sum(n), 0) AS BIGINT) AS total FROM s a JOIN s b ON a.ontology = b.ontology AND starts_with(b.path || '/', a.path || '/') LEFT JOIN f ON f.ontology = b.ontology AND f.class_id = b.class_id GROUP BY a.ontology, a.class_id""")
def subtree_sum_forest(spark, d):
    """Orders below every customer class and lines below every supplier class, in the version of one time."""
    o = read_table(spark, d, "orders", "o_custkey").select(F.lit("geo").alias("ontology"), F.concat(F.lit("C"), "o_custkey").alias("class_id"), F.lit(1).alias("m"))
    li = read_table(spark, d, "lineitem", "l_suppkey").select(F.lit("sup").alias("ontology"), F.concat(F.lit("S"), "l_suppkey").alias("class_id"), F.lit(1).alias("m"))
    snap = history.snapshot(W.forest_history(spark, d, AT), AT).filter("ontology != 'product'")
    return ops.subtree_sum(o.unionByName(li), snap, "m")


@register("multi_versions", O.forest() + O.path_of("P7", 2, "product_rows_of", "p") + O.path_of("N3", 1, "sup_rows_of", "n") + O.path_of("S2", 1, "sup_rows_of", "s") + O.path_of("S4", 0, "sup_rows_of", "s4") + f""",
  r AS (SELECT * FROM {O.SHIP} WHERE vf <= {_AT} AND {_AT} < vt),
  f AS (SELECT resource_id, version, bool_or(sup IN (SELECT class_id FROM s WHERE s.vf <= {_AT} AND {_AT} < s.vt UNION SELECT class_id FROM s4 WHERE s4.vf <= {_AT} AND {_AT} < s4.vt UNION SELECT class_id FROM n)) AS b, bool_or(product IN (SELECT class_id FROM p WHERE p.vf <= {_AT} AND {_AT} < p.vt)) AS c FROM r GROUP BY resource_id, version)
  SELECT resource_id, CAST(version AS INTEGER) AS version FROM f WHERE b AND NOT c""")
def multi_versions(spark, d):
    """Patterns of two hierarchies with versions, each in its version of the time asked."""
    e = constraint.And(constraint.Or("sup/S2:1", "sup/S4:0", "sup/N3:1"), constraint.Not("product/P7:2"))
    return query.personalize(W.shipment_index(spark, d), W.forest_history(spark, d, AT), e, AT).select("resource_id", F.col("version").cast("int").alias("version"))


# --- changes ------------------------------------------------------------------------------------------------------


def _snap(spark: SparkSession) -> DataFrame:
    return history.snapshot(W.example_history(spark, 0), W.T0)


@register("apply_all", _example_codes(_V4))
def apply_all(spark, d):
    """The three kinds of change in turn on one version."""
    return codes(evolve.apply_all(_snap(spark), [("under", "F", "H"), ("over", "C", "I"), ("delete", "B", None)]))


@register("relocate_leaf", _example_codes([("A", 1, 7, 1), ("C", 2, 3, 2), ("D", 3, 1, 3), ("E", 4, 2, 3), ("F", 5, 6, 2), ("G", 6, 4, 3), ("B", 7, 5, 3)]))
def relocate_leaf(spark, d):
    return codes(evolve.relocate_leaf(_snap(spark), "B", "F"))


@register("split_level", _example_codes([("A", 1, 9, 1), ("B", 2, 1, 2), ("Y", 3, 6, 2), ("X", 4, 5, 3), ("C", 5, 4, 4), ("D", 6, 2, 5), ("E", 7, 3, 5), ("F", 8, 8, 2), ("G", 9, 7, 3)]))
def split_level(spark, d):
    return codes(evolve.split_level(_snap(spark), "C", ["X", "Y"]))


@register("merge_level", _example_codes([("A", 1, 5, 1), ("B", 2, 1, 2), ("D", 3, 2, 2), ("E", 4, 3, 2), ("G", 5, 4, 2)]))
def merge_level(spark, d):
    return codes(evolve.merge_level(_snap(spark), ["C", "F"]))


@register("create_root", f"SELECT class_id, pre, post, lev, '1995-01-01' AS valid_from, '9999-12-31' AS valid_to FROM ({O.coded(O.GEO)}) UNION ALL SELECT 'r', 1, 1, 1, '2000-01-01', '9999-12-31'")
def create_root(spark, d):
    """A root of a new hierarchy comes into a relation that holds the customers'."""
    tree = history.load_initial(W.geo(spark, d), W.START)
    return dated(tree.unionByName(history.create_root(spark, "o", "r", W.T0, tree)))


_PAST = "1997-03-01"


@register("retro_change_geo", O.history(O.GEO, f"SELECT * FROM ({O.log()}) WHERE tm <= TIMESTAMP '{_PAST}' UNION ALL SELECT 1000000000, 'over', 'N3', 'NEW', TIMESTAMP '{_PAST}'") + f" SELECT class_id, pre, post, {O.DATED} FROM hist")
def retro_change_geo(spark, d):
    """One change in the past of the customers' hierarchy: what came later is replaced by the version it makes."""
    return dated(history.coalesced(history.apply(W.geo_history(spark, d), "over", "N3", "NEW", _PAST, "overwrite_future")))


@register("history_retro_geo", O.retro(O.GEO) + f" SELECT class_id, pre, post, {O.DATED} FROM hist")
def history_retro_geo(spark, d):
    """Changes out of order on the hierarchy of customers."""
    return dated(W.retro_history(spark, d))


def _tx_rows() -> list[tuple]:
    out = []
    for c, p, q, l in _V1:
        new = {r[0]: r for r in _V2}[c]
        same = new == (c, p, q, l)
        out.append((c, p, q, l, _DAYS[0], _DAYS[4] if same else "2011-01-01"))
        if not same:
            out.append((*new, "2011-01-01", _DAYS[4]))
    return [*out, ("H", 8, 6, 3, "2011-01-01", _DAYS[4])]


@register("tx_history", f"SELECT class_id, CAST(pre AS BIGINT) AS pre, CAST(post AS BIGINT) AS post, lev, valid_from, valid_to FROM ({O.literal('class_id, pre, post, lev, valid_from, valid_to', _tx_rows())})")
def tx_history(spark, d):
    """Transaction time alone: a change holds from when it is made."""
    bt = bitemporal.begin(W.example_history(spark, 0), "2010-01-01")
    return dated(bitemporal.known(bitemporal.apply_tx(bt, "under", "F", "H", "2011-01-01"), "2012-01-01"))


_RETRO_I = [("A", 1, 8, 1), ("B", 2, 1, 2), ("I", 3, 5, 2), ("C", 4, 4, 3), ("D", 5, 2, 4), ("E", 6, 3, 4), ("F", 7, 7, 2), ("G", 8, 6, 3)]
_BT = [("2001-06-01", "2010-06-01", _V2), ("2001-06-01", "2011-06-01", _RETRO_I), ("2000-03-01", "2011-06-01", _V1), ("2000-09-01", "2010-06-01", _V1)]


@register("bitemporal_changes", "SELECT as_of, known, class_id, CAST(pre AS BIGINT) AS pre, CAST(post AS BIGINT) AS post, lev FROM (" + O.literal("as_of, known, class_id, pre, post, lev", [(a, k, *r) for a, k, v in _BT for r in v]) + ")")
def bitemporal_changes(spark, d):
    """A change of the past made in 2011, asked about before and after that."""
    bt = bitemporal.begin(W.example_history(spark, 1), "2010-01-01")
    bt = staged(bitemporal.apply(bt, "over", "C", "I", "2000-07-01", "2011-01-01"), "bitemporal")
    out = None
    for at, known, _ in _BT:
        one = codes(bitemporal.snapshot_bt(bt, at, known)).select(F.lit(at).alias("as_of"), F.lit(known).alias("known"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@register("new_ids", f"SELECT seq, 'X' || substr(sha256('geo/' || seq), 1, 16) AS new_id FROM ({O.log()})")
def new_ids(spark, d):
    return W.log(spark, d).withColumn("s", F.col("seq").cast("string")).select("seq", history.new_id("ontology", "s").alias("new_id"))


@register("closed_forms", O.history() + """, n AS (SELECT k, count(*) AS n FROM st GROUP BY k), sc AS (SELECT k, class_id, path, row_number() OVER (PARTITION BY k ORDER BY path) AS pre, row_number() OVER (PARTITION BY k ORDER BY path || '~') AS post, length(path) - length(replace(path, '/', '')) AS lev FROM st)
  SELECT g.seq, g.op, count(*) AS touched FROM sc a JOIN sc b ON b.k = a.k + 1 AND b.class_id = a.class_id AND (a.pre, a.post, a.lev) <> (b.pre, b.post, b.lev) JOIN log g ON g.k = b.k GROUP BY g.seq, g.op""")
def closed_forms(spark, d):
    """Classes that each change re-codes, from three numbers of its target and the number of classes."""
    return cost.closed_forms(history.load_initial(W.geo(spark, d), W.START), W.log(spark, d)).filter("touched > 0").select("seq", "op", "touched")


@register("sharing_by_version", O.history() + """, c AS (SELECT tm, count(*) AS classes FROM rows_of GROUP BY tm), f AS (SELECT vf AS tm, count(*) AS touched FROM hist GROUP BY vf), e AS (SELECT DISTINCT vt AS tm FROM hist)
  SELECT strftime(tm, '%Y-%m-%d') AS valid_from, classes, coalesce(touched, 0) AS touched, round(1 - coalesce(touched, 0) / classes, 6) AS share FROM c LEFT JOIN f USING (tm) WHERE tm > TIMESTAMP '1995-01-01' AND (tm IN (SELECT tm FROM f) OR tm IN (SELECT tm FROM e))""")
def sharing_by_version(spark, d):
    s = cost.sharing_by_version(W.geo_history(spark, d))
    return s.select(day("valid_from").alias("valid_from"), "classes", F.col("touched").cast("bigint").alias("touched"), "share")


# --- navigation and patterns --------------------------------------------------------------------------------------


@register("ancestor_test", "SELECT 'N' || n_nationkey AS below, 'R' || n_regionkey AS up, CAST(1 AS INTEGER) AS proper FROM nation UNION ALL SELECT 'N' || n_nationkey, 'N' || n_nationkey, 0 FROM nation UNION ALL SELECT 'N' || n_nationkey, 'W', 1 FROM nation")
def ancestor_test(spark, d):
    """Every nation with itself and what is above it, by the tests on codes."""
    top = W.small(spark, d)
    a, b = top.filter(F.col("class_id").startswith("N")).alias("a"), F.broadcast(top).alias("b")  # 31 classes
    j = a.join(b, nav.is_ancestor_or_self("a", "b"))
    return j.select(F.col("a.class_id").alias("below"), F.col("b.class_id").alias("up"), nav.is_ancestor("a", "b").cast("int").alias("proper"))


@register("range_join", "SELECT 'R' || n_regionkey AS top, 'C' || c_custkey AS class_id FROM customer JOIN nation ON c_nationkey = n_nationkey UNION ALL SELECT 'R' || n_regionkey, 'N' || n_nationkey FROM nation UNION ALL SELECT 'R' || r_regionkey, 'R' || r_regionkey FROM region")
def range_join(spark, d):
    """All classes with the region they are below or at: points of preorder in ranges."""
    snap = W.geo(spark, d)
    return nav.join_descendants(snap.select("ontology", "pre", "class_id"), snap, snap.filter(F.col("class_id").startswith("R")).select("ontology", "class_id")).select("top", "class_id")


@register("lca_agg", "SELECT c_mktsegment AS segment, CASE WHEN count(DISTINCT c_nationkey) = 1 THEN 'N' || min(c_nationkey) WHEN count(DISTINCT n_regionkey) = 1 THEN 'R' || min(n_regionkey) ELSE 'W' END AS lca FROM (SELECT c_mktsegment || (c_nationkey % 3) || (c_custkey % 7) AS c_mktsegment, c_nationkey, n_regionkey, c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey) GROUP BY 1 HAVING count(DISTINCT c_custkey) > 1")
def lca_agg(spark, d):
    """The nearest class above all customers of each group."""
    c = read_table(spark, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    g = c.select(F.concat("c_mktsegment", F.col("c_nationkey") % 3, F.col("c_custkey") % 7).alias("segment"), F.concat(F.lit("C"), "c_custkey").alias("class_id"))
    many = g.groupBy("segment").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("segment")
    return ops.lca_agg(W.geo(spark, d), g.join(many, "segment"), "segment").select("segment", "lca")


_DEPTHS = (0, 1, 2, None)


@register("query_mix", O.history() + f""", t(as_of, t) AS (VALUES {', '.join(f"('{t}', TIMESTAMP '{t}')" for t in TIMES)}),
  x AS (SELECT as_of, t, class_id, path, lev, i FROM rows_of JOIN t ON tm <= t AND t < nxt WHERE class_id IN (SELECT 'N' || n_nationkey FROM nation UNION SELECT 'C' || c_custkey FROM customer WHERE c_custkey % 100 = 0)),
  up AS (SELECT x.as_of, x.t, x.class_id AS cx, x.lev - r.lev AS steps, r.class_id FROM x JOIN rows_of r ON r.i = x.i AND starts_with(x.path || '/', r.path || '/')),
  n AS (SELECT as_of, class_id, count(*) AS n FROM {O.DOSSIER} JOIN t ON vf <= t AND t < vt GROUP BY 1, 2)
  SELECT up.as_of, cx, CAST(d AS INTEGER) AS depth, CAST(sum(coalesce(n, 0)) AS BIGINT) AS answers FROM up JOIN (VALUES (0), (1), (2), (-1)) v(d) ON d < 0 OR steps <= d LEFT JOIN n ON n.as_of = up.as_of AND n.class_id = up.class_id GROUP BY 1, 2, 3""")
def query_mix(spark, d):
    """All nations and every hundredth customer, four depths, four times, over all dossiers: patterns are rows.

    Dossiers are counted by class and time once; the classes above all patterns are found by joins from parent to parent."""
    at = spark.createDataFrame([(t,) for t in TIMES], "as_of string").withColumn("t", F.col("as_of").cast("timestamp_ntz"))
    live = lambda df: df.join(F.broadcast(at), (F.col("valid_from") <= F.col("t")) & (F.col("t") < F.col("valid_to")))  # noqa: E731  four times
    snaps = staged(live(W.geo_history(spark, d)).select(F.col("as_of").alias("ontology"), "class_id", "pre", "post", "lev"), "snapshots")
    nations = read_table(spark, d, "nation", "n_nationkey").select(F.concat(F.lit("N"), "n_nationkey").alias("class_id"))
    hundredth = read_table(spark, d, "customer", "c_custkey").filter("c_custkey % 100 = 0").select(F.concat(F.lit("C"), "c_custkey").alias("class_id"))
    paths = nav.closure(snaps, snaps.join(nations.unionByName(hundredth), "class_id", "left_semi").select("ontology", "class_id"))
    per = live(W.dossier_index(spark, d)).groupBy(F.col("as_of").alias("ontology"), F.col("class_id").alias("above")).agg(F.count(F.lit(1)).alias("n"))
    got = paths.join(per, ["ontology", "above"], "left")
    cols = [F.sum(F.when(F.lit(True) if k is None else F.col("steps") <= k, F.coalesce("n", F.lit(0))).otherwise(0)).alias(str(-1 if k is None else k)) for k in _DEPTHS]
    wide = got.groupBy(F.col("ontology").alias("as_of"), F.col("class_id").alias("cx")).agg(*cols)
    return wide.unpivot(["as_of", "cx"], [str(-1 if k is None else k) for k in _DEPTHS], "depth", "answers").withColumn("depth", F.col("depth").cast("int"))


@register("stored_interval", O.on_path("N3") + " SELECT class_id, CAST(steps AS INTEGER) AS steps, strftime(greatest(vf, TIMESTAMP '1997-01-01'), '%Y-%m-%d') AS valid_from, strftime(least(vt, TIMESTAMP '1999-01-01'), '%Y-%m-%d') AS valid_to FROM path WHERE vf < TIMESTAMP '1999-01-01' AND vt > TIMESTAMP '1997-01-01'")
def stored_interval(spark, d):
    """A pattern over an interval, from the partitions of the store that the interval touches."""
    p = pattern.to_pathset(W.geo_history(spark, d, "1997-01-01", "1999-01-01"), "geo/N3", "1997-01-01", "1999-01-01")
    return p.select("class_id", "steps", day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("lateral_patterns", "SELECT 'N' || n_nationkey AS cx, 'N' || n_nationkey AS class_id, CAST(0 AS INTEGER) AS steps FROM nation UNION ALL SELECT 'N' || n_nationkey, 'R' || n_regionkey, 1 FROM nation")
def lateral_patterns(spark, d):
    """A table function asked for each row of another table, in SQL."""
    view = f"history_{uuid.uuid4().hex}"
    sqlfuncs.register(spark, history.load_initial(W.small(spark, d), W.START), view)
    asked = f"asked_{uuid.uuid4().hex}"
    read_table(spark, d, "nation", "n_nationkey").selectExpr("concat('N', n_nationkey) AS cx").createOrReplaceTempView(asked)
    return spark.sql(f"""SELECT q.cx, a.class_id, CAST(x.lev - a.lev AS INT) AS steps FROM {asked} q JOIN {view} x ON x.class_id = q.cx,
      LATERAL (SELECT class_id, lev, pre, post FROM {view} h WHERE h.ontology = x.ontology AND h.pre <= x.pre AND h.post >= x.post AND h.lev >= x.lev - 1) a""")


@register("sql_functions", "SELECT 'N' || n_nationkey AS class_id, CAST(count(c_custkey) AS BIGINT) AS below, bool_or(n_regionkey = 1) AS inside FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey GROUP BY n_nationkey")
def sql_functions(spark, d):
    """The tests on codes as SQL functions, and the snapshot as a table function."""
    view = f"history_{uuid.uuid4().hex}"
    sqlfuncs.register(spark, history.load_initial(W.geo(spark, d), W.START), view)
    return spark.sql("""SELECT s.class_id, subtree_size(s.pre, s.post, s.lev) AS below, is_descendant(r.pre, r.post, s.pre, s.post) AS inside
      FROM tree_snapshot(TIMESTAMP_NTZ '1995-06-01 00:00:00') s CROSS JOIN (SELECT pre, post FROM tree_snapshot(TIMESTAMP_NTZ '1995-06-01 00:00:00') WHERE class_id = 'R1') r WHERE s.class_id RLIKE '^N[0-9]+$'""")


# --- resources, text and answers ----------------------------------------------------------------------------------

_CLASSES = f"""(SELECT conv_id, turn, role, text, TIMESTAMP '1995-01-01' + to_days(CAST(conv_id * 37 % 2400 AS INTEGER)) AS vf,
  CASE role WHEN 'system' THEN ['R' || (conv_id % 5)] WHEN 'assistant' THEN ['N' || (conv_id % 25), 'N' || ((conv_id + turn) % 25)] ELSE ['N' || (conv_id % 25)] END AS classes FROM {O.TURNS})"""


def _talk(spark: SparkSession, d: str) -> DataFrame:
    return resources.inherited(W.turns(spark, d))


@register("turns_at", f"SELECT conv_id AS resource_id, 't' || turn AS elem_id FROM {_CLASSES} WHERE vf <= {_AT} UNION ALL SELECT DISTINCT conv_id, 'conv' FROM {_CLASSES} WHERE vf <= {_AT}")
def turns_at(spark, d):
    """Conversations in the form they had at a time."""
    return resources.at_time(_talk(spark, d), AT).select("resource_id", "elem_id")


@register("turns_now", f"SELECT conv_id AS resource_id, count(*) + 1 AS n FROM {O.TURNS} GROUP BY conv_id")
def turns_now(spark, d):
    """Conversations in their present form."""
    return resources.consolidated(_talk(spark, d)).groupBy("resource_id").agg(F.count(F.lit(1)).alias("n"))


@register("document_order", f"SELECT conv_id AS resource_id, 't' || turn AS elem_id, 1 + row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS place FROM {O.TURNS} UNION ALL SELECT DISTINCT conv_id, 'conv', 1 FROM {O.TURNS}")
def document_order(spark, d):
    return resources.in_document_order(W.turns(spark, d)).select("resource_id", "elem_id", F.col("elem_pre").alias("place"))


_HIT = f"list_has_any(classes, (SELECT list(class_id) FROM path WHERE vf <= {_AT} AND {_AT} < vt))"


@register("answers_conv", O.on_path("N3", 1) + f""", h AS (SELECT conv_id, turn, text FROM {_CLASSES} WHERE vf <= {_AT} AND {_HIT}),
  c AS (SELECT DISTINCT conv_id FROM {_CLASSES} WHERE vf <= {_AT} AND list_has_any(['N' || (conv_id % 25)], (SELECT list(class_id) FROM path WHERE vf <= {_AT} AND {_AT} < vt)))
  SELECT conv_id AS resource_id, 'conv' AS elem_id, coalesce(string_agg('t' || turn, ',' ORDER BY turn), '') AS parts, CAST(sum(coalesce(length(text), 0)) AS BIGINT) AS chars FROM c LEFT JOIN h USING (conv_id) GROUP BY conv_id
  UNION ALL SELECT conv_id, 't' || turn, '', coalesce(length(text), 0) FROM h WHERE conv_id NOT IN (SELECT conv_id FROM c)""")
def answers_conv(spark, d):
    """What a pattern returns: elements that qualify, each with what qualifies inside it."""
    talk = staged(_talk(spark, d), "turns")
    hits = query.personalize(resources.index(talk, "geo"), W.geo_history(spark, d, AT), "geo/N3:1", AT)
    a = query.answers(hits, talk, join="merge")
    chars = F.coalesce(F.length("content"), F.lit(0)) + F.aggregate("parts", F.lit(0), lambda n, x: n + F.coalesce(F.length(x["content"]), F.lit(0)))
    return a.select("resource_id", "elem_id", F.array_join(F.transform("parts", lambda x: x["elem_id"]), ",").alias("parts"), chars.cast("bigint").alias("chars"))


def _negated(kind: str) -> str:
    inside = "list_bool_or(list_transform(classes, lambda c: c = 'N3'))"
    test = f"NOT {inside}" if kind == "none" else "NOT list_bool_and(list_transform(classes, lambda c: c = 'N3'))"
    return f"SELECT conv_id AS resource_id, 't' || turn AS elem_id FROM {_CLASSES} WHERE vf <= TIMESTAMP '1995-06-01' AND {test} UNION ALL SELECT DISTINCT conv_id, 'conv' FROM {_CLASSES} WHERE vf <= TIMESTAMP '1995-06-01' AND conv_id % 25 <> 3"


def _not_n3(spark: SparkSession, d: str, how: str) -> DataFrame:
    tree = history.load_initial(W.small(spark, d), W.START)
    return query.personalize(resources.index(_talk(spark, d), "geo"), tree, constraint.Not("geo/N3:0"), "1995-06-01", negation=how).select("resource_id", "elem_id")


@register("not_turns", _negated("none"))
def not_turns(spark, d):
    """Turns none of whose classes is the one named."""
    return _not_n3(spark, d, "none_inside")


@register("not_any_turns", _negated("any"))
def not_any_turns(spark, d):
    """Turns some class of which is not the one named: turns of two classes tell the two readings apart."""
    return _not_n3(spark, d, "any_outside")


_WORDS = r"list_contains(string_split_regex(lower(text), '[^\p{L}\p{N}]+'), 'the')"


def _turn_elements(spark: SparkSession, d: str) -> DataFrame:
    path = F.when(F.col("tag") == "turn", "/conversation/turn").otherwise("/conversation")
    return W.turns(spark, d).withColumn("path", path).select("resource_id", "elem_id", "version", "content", "path")


@register("text_words", f"SELECT conv_id AS resource_id, 't' || turn AS elem_id FROM {O.TURNS} WHERE {_WORDS}")
def text_words(spark, d):
    """A constraint on structure and a keyword: turns, below the top, with a whole word."""
    return query.text(_turn_elements(spark, d), query.TextConstraint(path="/conversation//turn", words=("The",))).select("resource_id", "elem_id")


@register("request_words", O.on_path("N3", 1) + f" SELECT conv_id AS resource_id, 't' || turn AS elem_id FROM {_CLASSES} WHERE vf <= {_AT} AND {_HIT} AND {_WORDS}")
def request_words(spark, d):
    """A request with all three clauses."""
    index = resources.index(_talk(spark, d), "geo")
    return query.request(index, W.geo_history(spark, d, AT), f"applicable geo/N3:1; valid {AT}; text //turn ~ 'the'", elements=_turn_elements(spark, d)).select("resource_id", "elem_id")


@register("inherit_flags", f"SELECT role, count(*) AS turns, count(*) FILTER (role IS DISTINCT FROM 'system') AS inherits FROM {O.TURNS} GROUP BY role")
def inherit_flags(spark, d):
    """Turns by role, and how many take their classes over from the conversation."""
    t = W.turns(spark, d).filter("tag = 'turn'")
    roles = W.first_turns(spark, d).select(F.col("conv_id").alias("resource_id"), F.concat(F.lit("t"), "turn").alias("elem_id"), "role")
    return t.join(roles, ["resource_id", "elem_id"]).groupBy("role").agg(F.count(F.lit(1)).alias("turns"), F.count(F.when(resources.is_inherited(), 1)).alias("inherits"))


@register("dimension_index", f"""SELECT resource_id, dimension, strftime(f, '%Y-%m-%d') AS valid_from, strftime(t, '%Y-%m-%d') AS valid_to, ontology, class_id FROM (
  SELECT DISTINCT resource_id, version, 'validity' AS dimension, vf AS f, vt AS t, product, sup FROM {O.SHIP} UNION ALL SELECT DISTINCT resource_id, version, 'publication', vf + to_days(30), {O.END}, product, sup FROM {O.SHIP}),
  LATERAL (SELECT 'product' AS ontology, product AS class_id UNION ALL SELECT 'sup', sup)""")
def dimension_index(spark, d):
    """Resources with two temporal dimensions and classes of two hierarchies, as one index."""
    s = W.shipments(spark, d)
    wide = s.groupBy("resource_id", "version", "valid_from", "valid_to").pivot("ontology", ["product", "sup"]).agg(F.collect_set("class_id"))
    one = wide.select("resource_id", "version", "valid_from", "valid_to", F.explode("product").alias("p"), "sup").withColumn("u", F.explode("sup"))
    period = lambda f, t: F.struct(f.alias("from"), t.alias("to"))
    both = F.map_concat(F.create_map(F.lit("validity"), period(F.col("valid_from"), F.col("valid_to"))), F.map_from_entries(F.array(F.struct(F.lit("publication"), period(F.timestamp_add("DAY", F.lit(30), "valid_from"), F.expr(UC_SQL))))))
    refs = F.create_map(F.lit("product"), F.array("p"), F.lit("sup"), F.array("u"))
    rows = resources.dimensions(one.withColumns({"dims": both, "refs": refs}), "dims", "refs", ["resource_id"])
    return rows.withColumns({"valid_from": day("valid_from"), "valid_to": day("valid_to")})


def _markup(spark: SparkSession, d: str) -> DataFrame:
    """A page a region with its nations, list items and paragraphs left open, classes named in attributes."""
    n = read_table(spark, d, "nation").orderBy("n_nationkey")
    item = F.concat(F.lit('<li data-class="N'), "n_nationkey", F.lit(", R"), "n_regionkey", F.lit('"><p>'), "n_name", F.lit("<br>"))
    g = n.groupBy("n_regionkey").agg(F.array_sort(F.collect_list(F.struct("n_nationkey", item.alias("x")))).alias("xs"))
    body = F.array_join(F.transform("xs", lambda x: x["x"]), "")
    return g.select(F.col("n_regionkey").cast("bigint").alias("page"), F.concat(F.lit("<html><body><nav><a href='x'>up</a></nav><article><ul>"), body, F.lit("</ul><p>end</article></body>")).alias("html"))


@register("attribute_markup", "SELECT n_regionkey::BIGINT AS resource_id, 'N' || n_nationkey AS class_id FROM nation UNION ALL SELECT n_regionkey, 'R' || n_regionkey FROM nation")
def attribute_markup(spark, d):
    """Classes named in attributes of elements."""
    return resources.parse_attributes(_markup(spark, d), "page", "html").select("resource_id", "class_id")


@register("html_built", """SELECT n_regionkey::BIGINT AS resource_id, tag, n FROM (SELECT n_regionkey, count(*) AS c FROM nation GROUP BY n_regionkey),
  LATERAL (SELECT unnest(['html', 'body', 'nav', 'a', 'article', 'ul', 'li', 'p', 'br']) AS tag, unnest([1, 1, 1, 1, 1, 1, c, c + 1, c]) AS n)""")
def html_built(spark, d):
    """Elements of pages whose tree is known, open ones among them, by tag."""
    return resources.parse_html(_markup(spark, d), "page", "html").groupBy("resource_id", "tag").agg(F.count(F.lit(1)).alias("n"))


@register("twig_built", "SELECT n_regionkey::BIGINT AS resource_id, count(*) AS n FROM nation GROUP BY n_regionkey")
def twig_built(spark, d):
    """A twig with branches: paragraphs of list items, in pages with a link in their navigation."""
    e = resources.parse_html(_markup(spark, d), "page", "html")
    return twig.match(e, "body[nav/a]//ul/li[p//br]/p").groupBy("resource_id").agg(F.count(F.lit(1)).alias("n"))


@register("twig_holistic", "SELECT n_regionkey::BIGINT AS resource_id, count(*) AS n FROM nation WHERE n_regionkey = (SELECT n_regionkey FROM nation WHERE n_nationkey = 3) GROUP BY n_regionkey")
def twig_holistic(spark, d):
    """Time and classes first, the twig in what is left; no other page is parsed."""
    pages = _markup(spark, d)
    start, end = F.lit("1990-01-01").cast("timestamp_ntz"), F.expr(UC_SQL)
    index = resources.index(pages.select(F.col("page").alias("resource_id"), F.lit("page").alias("elem_id"), F.lit(1).alias("version"), F.array(F.concat(F.lit("R"), "page")).alias("classes"), start.alias("valid_from"), end.alias("valid_to")), "geo")
    hit = query.personalize(index, history.load_initial(W.small(spark, d), W.START), "geo/N3:1", "1995-06-01")
    return twig.holistic(pages, "page", "html", hit, "article//li").groupBy("resource_id").agg(F.count(F.lit(1)).alias("n"))


def _tree_elements(spark: SparkSession, d: str) -> DataFrame:
    """The customers' hierarchy as elements of one resource a region."""
    g = W.geo(spark, d).filter("lev > 1")
    top = nav.join_descendants(g.select("ontology", "pre", "post", "lev", "class_id"), g, g.filter("lev = 2").select("ontology", "class_id"))
    tag = F.when(F.col("lev") == 2, "region").when(F.col("lev") == 3, "nation").otherwise("customer")
    return top.select(F.substring("top", 2, 10).cast("bigint").alias("resource_id"), F.col("class_id").alias("elem_id"), F.col("pre").alias("elem_pre"), F.col("post").alias("elem_post"), (F.col("lev") - 1).alias("elem_lev"), tag.alias("tag"))


@register("twig_geo", "SELECT n_regionkey::BIGINT AS resource_id, 'N' || n_nationkey AS elem_id FROM nation WHERE n_nationkey IN (SELECT c_nationkey FROM customer)")
def twig_geo(spark, d):
    """Nations with a customer, as a twig over the hierarchy's own elements."""
    return twig.match(_tree_elements(spark, d), "/region/nation[customer]").select("resource_id", "elem_id")


@register("structural_geo", "SELECT n_regionkey::BIGINT AS resource_id, 'N' || n_nationkey AS a, 'C' || c_custkey AS d FROM customer JOIN nation ON c_nationkey = n_nationkey")
def structural_geo(spark, d):
    return twig.structural_join(_tree_elements(spark, d), "nation", "customer", child=True)


# --- baselines, several parents -----------------------------------------------------------------------------------


@register("direct_scheme", f"""WITH g AS (SELECT class_id, pre FROM ({O.coded(O.GEO)})), t AS (SELECT pre AS p FROM g WHERE class_id = 'N3')
  SELECT count(*) FILTER (pre >= p) AS rewritten, count(*) AS index_rows, CAST(0 AS BIGINT) AS wrong FROM {O.DOSSIER} r JOIN g USING (class_id), t WHERE r.vf < r.vt""")
def direct_scheme(spark, d):
    """An index that holds codes, carried through one change, against one built anew."""
    before = staged(W.geo(spark, d), "before")
    after = evolve.insert_over(before, "N3", "NEW")
    index = W.dossier_index(spark, d)
    keep = ["resource_id", "elem_id", "version"]
    old = baseline.direct_codes(index, before)
    now = baseline.propagate(old, before, after)
    fresh = baseline.direct_codes(index, after).select("ontology", *keep, F.col("code").alias("right"))
    j = now.join(fresh, ["ontology", *keep], "left")
    return j.agg(F.count(F.when(F.col("rewritten"), 1)).alias("rewritten"), F.count(F.lit(1)).alias("index_rows"), F.count(F.when(~F.col("code").eqNullSafe(F.col("right")), 1)).alias("wrong"))


def _dag_edges(spark: SparkSession, d: str) -> DataFrame:
    """Parts under their brand always, and under a size band from the year of their key on."""
    e = W.part_dag(spark, d)
    year = F.when(F.col("class_id").startswith("P") & F.col("parent_id").startswith("Z"), F.lit(1996) + F.pmod(F.substring("class_id", 2, 12).cast("bigint"), F.lit(4))).otherwise(F.lit(1990))
    return e.select("class_id", "parent_id", F.make_timestamp_ntz(year.cast("int"), F.lit(1), F.lit(1), F.lit(0), F.lit(0), F.lit(0)).alias("valid_from"), F.expr(UC_SQL).alias("valid_to"))


@register("dag_temporal", """SELECT 'P5' AS class_id, '1990-01-01' AS valid_from, '9999-12-31' AS valid_to UNION ALL SELECT 'B:' || p_type || ':' || p_brand, '1990-01-01', '9999-12-31' FROM part WHERE p_partkey = 5 UNION ALL SELECT 'T:' || p_type, '1990-01-01', '9999-12-31' FROM part WHERE p_partkey = 5
  UNION ALL SELECT 'Z' || ((p_size - 1) // 10), (1996 + 5 % 4) || '-01-01', '9999-12-31' FROM part WHERE p_partkey = 5 UNION ALL SELECT 'ALL', (1996 + 5 % 4) || '-01-01', '9999-12-31'""")
def dag_temporal(spark, d):
    """A class and what is above it within two steps, and when; the top is that near only by the band."""
    r = dag.resolve_over(_dag_edges(spark, d), "P5", 2)
    return r.select("class_id", day("valid_from").alias("valid_from"), day("valid_to").alias("valid_to"))


@register("dag_pattern", "SELECT 'P5' AS class_id, CAST(0 AS BIGINT) AS steps UNION ALL SELECT 'B:' || p_type || ':' || p_brand, 1 FROM part WHERE p_partkey = 5 UNION ALL SELECT 'Z' || ((p_size - 1) // 10), 1 FROM part WHERE p_partkey = 5")
def dag_pattern(spark, d):
    return dag.resolve(staged(dag.encode_dag(W.part_dag(spark, d), "product"), "dag"), "P5", 1)


@register("vector_pattern", O.on_path("N3", 1) + """, q AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0), s AS (SELECT vec_id, round(list_cosine_similarity(CAST(embedding AS DOUBLE[]), CAST(q.e AS DOUBLE[])), 6) AS score FROM embeddings, q
    WHERE 'R' || (label % 5) IN (SELECT class_id FROM path WHERE vf <= """ + _AT + " AND " + _AT + """ < vt)) SELECT vec_id, score FROM s ORDER BY score DESC, vec_id LIMIT 10""")
def vector_pattern(spark, d):
    """Vectors whose class a pattern reaches at a time, then the nearest ten by cosine: a report of ten."""
    e = read_table(spark, d, "embeddings", "vec_id", "embedding", "label")
    start, end = F.lit("1990-01-01").cast("timestamp_ntz"), F.expr(UC_SQL)
    index = resources.index(e.filter("label is not null").select(F.col("vec_id").alias("resource_id"), F.lit("v").alias("elem_id"), F.lit(1).alias("version"), F.array(F.concat(F.lit("R"), F.col("label") % 5)).alias("classes"), start.alias("valid_from"), end.alias("valid_to")), "geo")
    hit = query.personalize(index, W.geo_history(spark, d, AT), "geo/N3:1", AT).select(F.col("resource_id").alias("vec_id"))
    asked = (e.filter("vec_id = 0").select("embedding").first() or [[]])[0]  # one row
    q = F.array(*[F.lit(float(x)) for x in asked])
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
    score = dot(F.col("embedding"), q) / F.sqrt(dot(F.col("embedding"), F.col("embedding"))) / F.sqrt(dot(q, q))
    return e.join(hit, "vec_id", "left_semi").select("vec_id", F.round(score, 6).alias("score")).orderBy(F.col("score").desc(), "vec_id").limit(10)


# --- analytic operators -------------------------------------------------------------------------------------------


@register("ranked_orders", """SELECT o_orderkey, CAST(row_number() OVER w AS INTEGER) AS "row", CAST(rank() OVER v AS INTEGER) AS rank, CAST(dense_rank() OVER v AS INTEGER) AS dense, CAST(ntile(4) OVER w AS INTEGER) AS quarter, round(percent_rank() OVER v, 6) AS share
  FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderdate)""")
def ranked_orders(spark, d):
    o = read_table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    by_date = ops.ranked_classes(o, "o_custkey", ["o_orderdate"]).select("o_orderkey", "rank", "dense", F.round("share", 6).alias("share"))
    tied = ops.ranked_classes(o, "o_custkey", ["o_orderdate", "o_orderkey"]).select("o_orderkey", "row", "quarter")
    return by_date.join(tied, "o_orderkey")


@register("moving_changes", """WITH n AS (SELECT event_type, CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY 1, 2)
  SELECT event_type, strftime(day, '%Y-%m-%d') AS day, n, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN INTERVAL 6 DAYS PRECEDING AND CURRENT ROW) AS BIGINT) AS moving FROM n""")
def moving_changes(spark, d):
    """Events of each kind a day, and over the seven days up to it, by a frame of days."""
    e = read_table(spark, d, "events", "ts", "event_type").groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    m = ops.moving_sum(e.withColumn("at", F.datediff("day", F.lit("2020-01-01").cast("date"))), "event_type", "at", "n", 7)
    return m.select("event_type", F.date_format("day", "yyyy-MM-dd").alias("day"), "n", "moving")


@register("event_props", "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS k, count(*) FILTER (json_extract(props, '$.k') IS NULL) AS without FROM events GROUP BY event_type")
def event_props(spark, d):
    """A field of a JSON column, read with a declared schema."""
    e = read_table(spark, d, "events", "event_type", "props").withColumn("p", F.from_json("props", "k bigint"))
    return e.groupBy("event_type").agg(F.sum("p.k").alias("k"), F.count(F.when(F.get_json_object("props", "$.k").isNull(), 1)).alias("without"))


@register("xml_functions", "SELECT 'R' || r_regionkey AS region, count(n_nationkey) AS nations, string_agg(n_name, ',' ORDER BY n_nationkey) AS names FROM region JOIN nation ON n_regionkey = r_regionkey GROUP BY r_regionkey")
def xml_functions(spark, d):
    """Documents made as XML text and read by paths and by a declared schema."""
    n = read_table(spark, d, "nation")
    item = F.struct(F.col("n_nationkey").alias("key"), F.concat(F.lit("<n>"), "n_name", F.lit("</n>")).alias("x"))
    g = n.groupBy("n_regionkey").agg(F.array_join(F.transform(F.array_sort(F.collect_list(item)), lambda i: i["x"]), "").alias("xs"))
    doc = g.select(F.concat(F.lit("<region><id>R"), "n_regionkey", F.lit("</id>"), "xs", F.lit("</region>")).alias("x"))
    names = F.from_xml("x", "id string, n array<string>")["n"]
    return doc.select(F.xpath_string("x", F.lit("region/id")).alias("region"), F.size(F.xpath("x", F.lit("region/n/text()"))).cast("bigint").alias("nations"), F.array_join(names, ",").alias("names"))


@register("coalesced_udaf", """WITH p AS (SELECT o_custkey AS k, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS a FROM orders), m AS (SELECT *, a + 100 AS b, max(a + 100) OVER (PARTITION BY k ORDER BY a ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS r FROM p)
  SELECT k, count(*) FILTER (r IS NULL OR a > r) AS periods FROM m GROUP BY k""")
def coalesced_udaf(spark, d):
    """Overlapping periods of each customer, put together by an aggregate function of our own."""
    o = read_table(spark, d, "orders", "o_custkey", "o_orderdate").select(F.col("o_custkey").alias("k"), F.datediff("o_orderdate", F.lit("1990-01-01").cast("date")).cast("bigint").alias("a"))
    return o.withColumn("b", F.col("a") + 100).groupBy("k").agg(udfs.coalesce_periods("a", "b").alias("p")).select("k", F.size("p").cast("bigint").alias("periods"))


@register("html_udtf", "SELECT n_regionkey::BIGINT AS page, count(*) AS n FROM nation GROUP BY n_regionkey")
def html_udtf(spark, d):
    """Elements by a table function in SQL, asked for each page."""
    udfs.register(spark)
    view = f"pages_{uuid.uuid4().hex}"
    _markup(spark, d).createOrReplaceTempView(view)
    return spark.sql(f"SELECT page, count(*) AS n FROM {view}, LATERAL parse_html(html) WHERE tag = 'li' GROUP BY page")


# --- sources, sinks, streams --------------------------------------------------------------------------------------


def _folder(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/tables/{name}-{uuid.uuid4().hex}"


@register("log_round_trip", f"SELECT seq, op, target, new_id, strftime(tm, '%Y-%m-%d') AS day FROM ({O.log()})")
def log_round_trip(spark, d):
    """A change log written as CSV and read with its declared schema."""
    path = _folder(spark, "log")
    W.log(spark, d).write.option("header", True).csv(path)
    return io.read_log(spark, path, "csv").select("seq", "op", "target", "new_id", day("at").alias("day"))


@register("classes_round_trip", O.coded(O.SMALL))
def classes_round_trip(spark, d):
    """A classification written as lines of text, read and coded."""
    path = _folder(spark, "classes")
    W.small_edges(spark, d).write.option("sep", ";").csv(path)
    return codes(encode.encode_tree(io.read_classes(spark, path), "geo"))


@register("xml_round_trip", f"SELECT conv_id AS resource_id, count(*) + 1 AS n, CAST(sum(coalesce(length(trim(text)), 0)) > 0 AS BOOLEAN) AS told FROM {O.TURNS} GROUP BY conv_id")
def xml_round_trip(spark, d):
    """Assembled resources written as XML and read back row by row."""
    path = _folder(spark, "documents")
    io.write_documents(resources.assemble(_talk(spark, d).withColumn("content", F.translate("content", "\x00\x01\x0b\x0c", ""))), path, "xml")
    back = io.read_xml(spark, path, "resource", "resource_id bigint, elements array<struct<elem_pre: bigint, elem_id: string, content: string>>")
    return back.select("resource_id", F.size("elements").cast("bigint").alias("n"), F.exists("elements", lambda x: F.length(x["content"]) > 0).alias("told"))


def _feed(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.readStream.schema(io.TABLES[name]).option("pathGlobFilter", f"{name}.parquet").parquet(d)


def _now(df: DataFrame, spark: SparkSession) -> DataFrame:
    """What a stream gives once it has read all there is."""
    path = _folder(spark, "stream")
    df.writeStream.format("parquet").option("checkpointLocation", path + "-state").trigger(availableNow=True).start(path).awaitTermination()
    return spark.read.schema(df.schema).parquet(path)


@register("stream_changes", O.history(O.SMALL, O.log(nations=True)) + f" SELECT class_id, pre, post, {O.DATED} FROM hist")
def stream_changes(spark, d):
    """The change log as a stream, kept on storage by a writer; the result is the state it leaves."""
    events = read_table(spark, d, "events", "event_id")
    n, root = events.count(), _folder(spark, "stream")
    base = staged(history.load_initial(W.small(spark, d), W.START), "base")
    writer = stream.HistoryWriter(root, base)
    writer.start(stream.changes(_feed(spark, d, "events"), lambda e: W.events_log(e, n, only_nations=True)), root + "/state").awaitTermination()
    return dated(writer.state())


@register("stream_late", f"SELECT seq, op, target FROM ({O.log('geo', True)}) WHERE tm < TIMESTAMP '1998-01-01'")
def stream_late(spark, d):
    """Changes that start before the newest version, set aside by a writer that does not rewrite."""
    events = read_table(spark, d, "events", "event_id")
    n, root = events.count(), _folder(spark, "stream")
    base = staged(history.load_initial(W.small(spark, d), "1998-01-01"), "base")
    writer = stream.HistoryWriter(root, base, "quarantine")
    writer.start(stream.changes(_feed(spark, d, "events"), lambda e: W.events_log(e, n, only_nations=True)), root + "/state").awaitTermination()
    return writer.late().select("seq", "op", "target")


@register("stream_rate", "SELECT strftime(w, '%Y-%m-%d') AS start, event_type, count(*) AS n FROM events, LATERAL (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS w) GROUP BY 1, 2")
def stream_rate(spark, d):
    """Events in windows of two days that slide by one, kept complete to the end of the stream."""
    name = f"rate_{uuid.uuid4().hex}"
    rate = stream.change_rate(_feed(spark, d, "events"), "2 days", "1 day")
    q = rate.writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).select(day("start").alias("start"), "event_type", "n")


@register("stream_sessions", """WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOURS THEN 0 ELSE 1 END AS fresh FROM events),
  s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def stream_sessions(spark, d):
    """Bursts of events of one user, kept on storage by a writer; the result is the state it leaves."""
    root = _folder(spark, "stream")
    writer = stream.SessionWriter(spark, root)
    writer.start(_feed(spark, d, "events"), root + "/state").awaitTermination()
    return writer.state().select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@register("stream_personalize", O.on_path("N3", 1) + """, o AS (SELECT o_orderkey, o_orderdate, 'N' || c_nationkey AS class_id FROM orders JOIN customer ON o_custkey = c_custkey)
  SELECT o_orderkey AS resource_id, class_id FROM o JOIN path p USING (class_id) WHERE p.vf <= o_orderdate AND o_orderdate < p.vt""")
def stream_personalize(spark, d):
    """A stream of orders against the hierarchy version in force on their day."""
    c = read_table(spark, d, "customer", "c_custkey", "c_nationkey")
    o = _feed(spark, d, "orders").join(c, F.col("o_custkey") == F.col("c_custkey"))
    rows = o.select(F.col("o_orderkey").alias("resource_id"), F.lit("geo").alias("ontology"), F.concat(F.lit("N"), "c_nationkey").alias("class_id"), F.col("o_orderdate").alias("valid_from"))
    return _now(stream.personalize(rows, W.geo_history(spark, d), "geo/N3:1").select("resource_id", "class_id"), spark)
