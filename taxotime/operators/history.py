"""The multi-version hierarchy as one valid-time relation, and how changes move it on.

``apply`` makes one change, ``replay`` a whole log in one pass over the classes. Both have two modes: "append", where a
change starts later than every version, and "overwrite_future", where it may start at any time and whatever was valid
from later on is replaced by the version it makes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from datetime import datetime

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import nav
from ..functions.timeline import coalesce, valid_at
from ..schemas import TREE, UC, UC_SQL, InvalidChange, conform, ts
from ..sources.shared import staged
from . import evolve
from .evolve import Target


def create_root(spark: SparkSession, ontology: str, class_id: str, at, tree: DataFrame | None = None) -> DataFrame:
    """A relation of one root from ``at`` on; ``tree``, if given, must be empty."""
    if tree is not None and not tree.filter(F.col("ontology") == ontology).isEmpty():
        raise InvalidChange("there is a root already")
    row = spark.range(1).select(F.lit(ontology).alias("ontology"), F.lit(class_id).alias("class_id"), F.lit(1).alias("pre"), F.lit(1).alias("post"), F.lit(1).alias("lev"), ts(at).alias("valid_from"), F.expr(UC_SQL).alias("valid_to"))
    return conform(row, TREE)


def load_initial(coded: DataFrame, at) -> DataFrame:
    """A coded hierarchy as the first version, valid from ``at`` on."""
    return conform(coded.withColumns({"valid_from": ts(at), "valid_to": F.expr(UC_SQL)}), TREE)


def current(tree: DataFrame) -> DataFrame:
    return tree.filter(F.col("valid_to") == F.expr(UC_SQL)).select("ontology", "class_id", "pre", "post", "lev")


def snapshot(tree: DataFrame, at) -> DataFrame:
    return tree.filter(valid_at(at)).select("ontology", "class_id", "pre", "post", "lev")


def lookup(tree: DataFrame, ids: DataFrame, at) -> DataFrame:
    """Codes of class ids at a time: ids are stable, so what refers to classes is never rewritten.

    ``ids`` has class_id and, where several hierarchies may hold it, ontology; without that every hierarchy answers."""
    return ids.join(snapshot(tree, at), [c for c in ("ontology", "class_id") if c in ids.columns])


def classify_overlap(tree: DataFrame, at) -> DataFrame:
    """Each row with what a change from ``at`` on does to its period: untouched, cut or covered."""
    t = ts(at)
    kind = F.when(F.col("valid_to") <= t, "untouched").when(F.col("valid_from") >= t, "covered").otherwise("cut")
    return tree.withColumn("overlap", kind)


def _home(tree: DataFrame, target: str, at) -> str:
    """The one hierarchy that holds a class at a time."""
    found = [r[0] for r in snapshot(tree, at).filter(F.col("class_id") == target).select("ontology").distinct().take(2)]
    if not found:
        raise InvalidChange(f"no class {target!r}")
    if len(found) > 1:
        raise InvalidChange(f"{target!r} is in several hierarchies; name one")
    return found[0]


def apply(tree: DataFrame, op: str, target: str, new_id: str | None, at, mode: str = "append", ontology: str | None = None) -> DataFrame:
    """The history after one change of one hierarchy at ``at``; other hierarchies of the relation are passed on as they are.

    The target is the row valid at ``at``; ``ontology`` may be left out if only one hierarchy holds it. Rows that end by
    then stay; rows that start later are replaced by what the change makes of the version valid at ``at``; that version's
    rows are cut where their codes change and go on to the open end where they don't. Changes at one time make one
    version, so no empty period arises.
    """
    t = ts(at)
    ontology = _home(tree, target, at) if ontology is None else ontology
    mine = F.col("ontology") == ontology
    own, others = tree.filter(mine), tree.filter(~mine)
    if mode == "append" and not own.filter(F.col("valid_from") > t).isEmpty():
        raise InvalidChange("a version starts later; use mode='overwrite_future'")
    x = evolve.check(snapshot(own, at), op, target, new_id)
    pre, post, lev = evolve.recode(op, x, F.col("pre"), F.col("post"), F.col("lev"))
    now = valid_at(t)
    gone = (F.col("class_id") == target) & F.lit(op == "delete")
    same = (pre == F.col("pre")) & (post == F.col("post")) & (lev == F.col("lev")) & ~gone
    uc = F.expr(UC_SQL)
    old = F.struct(F.col("pre"), F.col("post"), F.col("lev"), F.col("valid_from"), F.when(now & same, uc).when(now, t).otherwise(F.col("valid_to")).alias("valid_to"))
    new = F.struct(pre.alias("pre"), post.alias("post"), lev.alias("lev"), t.alias("valid_from"), uc.alias("valid_to"))
    both = F.when(~now | same, F.array(old)).when(gone, F.array(old)).otherwise(F.array(old, new))
    out = own.filter((F.col("valid_from") <= t)).select("ontology", "class_id", F.explode(both).alias("r")).select("ontology", "class_id", "r.*")
    if op != "delete":
        p, q, l = evolve.new_codes(op, x)
        row = own.filter((F.col("class_id") == target) & valid_at(t)).select("ontology", F.lit(new_id).alias("class_id"), F.lit(p).alias("pre"), F.lit(q).alias("post"), F.lit(l).alias("lev"), t.alias("valid_from"), uc.alias("valid_to"))
        out = out.unionByName(conform(row, TREE))
    return conform(out.filter("valid_from < valid_to").unionByName(others), TREE)


# --- a log in one pass --------------------------------------------------------------------------------------------


@dataclass
class Resolved:
    """A log with the codes of its targets at the time of each change; what became of each entry. The changes of one
    hierarchy follow each other in order of time; hierarchies don't touch each other."""

    ontology: list[str] = field(default_factory=list)
    at: list[datetime] = field(default_factory=list)
    op: list[str] = field(default_factory=list)
    codes: list[tuple[int, int, int]] = field(default_factory=list)
    target: list[str] = field(default_factory=list)
    new_id: list[str | None] = field(default_factory=list)
    seq: list[int] = field(default_factory=list)
    skipped: list[tuple[int, str]] = field(default_factory=list)
    cut: dict[str, datetime] = field(default_factory=dict)  # where the log goes back behind versions of the base

    def add(self, ontology: str, e, codes: tuple[int, int, int]) -> None:
        for name, value in (("ontology", ontology), ("at", e["at"]), ("op", e["op"]), ("codes", codes), ("target", e["target"]), ("new_id", e["new_id"]), ("seq", e["seq"])):
            getattr(self, name).append(value)


def _step(op: str, p: int, q: int, l: int, pre: np.ndarray, post: np.ndarray, lev: np.ndarray) -> None:
    """One change on arrays of codes, in place."""
    if op == "under":
        later = post >= q
        pre += later & (pre > p)
        post += later
    elif op == "over":
        inside = (pre >= p) & (post <= q)
        pre += pre >= p
        post += post > q
        lev += inside
    else:
        inside = (pre > p) & (post < q)
        pre -= pre > p
        post -= post > q
        lev -= inside


class Followed:
    """The codes of the classes that a log names, in arrays that grow; a class that is gone leaves its slot to the next."""

    def __init__(self, ids: list[str], codes: np.ndarray):
        self.slot = {c: k for k, c in enumerate(ids)}
        self.free: list[int] = []
        self.codes = [np.ascontiguousarray(codes[:, k]) for k in range(3)]
        self.used = len(ids)

    def copy(self) -> Followed:
        out = Followed([], np.zeros((0, 3), np.int64))
        out.slot, out.free, out.codes, out.used = dict(self.slot), list(self.free), [c[: self.used].copy() for c in self.codes], self.used
        return out

    def of(self, class_id: str) -> tuple[int, int, int]:
        k = self.slot[class_id]
        return tuple(int(c[k]) for c in self.codes)

    def do(self, op: str, target: str, new_id: str | None, codes: tuple[int, int, int]) -> None:
        _step(op, *codes, *(c[: self.used] for c in self.codes))
        if op == "delete":
            self.free.append(self.slot.pop(target))
            return
        if self.free:
            k = self.free.pop()
        else:
            k, self.used = self.used, self.used + 1
            if k == len(self.codes[0]):
                self.codes = [np.concatenate([c, np.zeros(max(16, len(c)), np.int64)]) for c in self.codes]
        self.slot[new_id] = k
        for c, value in zip(self.codes, evolve.new_codes(op, Target(*codes))):
            c[k] = value


class Fold:
    """The log of one hierarchy, decided entry by entry.

    What a change does to a class depends on that class's codes and the target's alone, so following the classes that the
    log names is exact. States are kept at some of the changes only, so that one that goes back finds its state by doing
    few changes again; memory is that of the named classes times the root of the number of changes.
    """

    def __init__(self, start: Followed, first: datetime | None, newest: datetime | None, mode: str, changes: int, at_time, children):
        self.state, self.first, self.newest, self.mode = start, first, newest, mode
        self.at_time, self.children = at_time, children
        self.every = max(16, int(changes**0.5))
        self.done: list[tuple] = []  # (entry, codes of its target)
        self.cut: datetime | None = None
        self.kept = [(0, start.copy())] if mode == "overwrite_future" else []

    def _back_to(self, held: int) -> Followed:
        """The state after the first ``held`` changes."""
        if held == len(self.done):
            return self.state
        at, state = next((k, s) for k, s in reversed(self.kept) if k <= held)
        state = state.copy()
        for e, codes in self.done[at:held]:
            state.do(e["op"], e["target"], e["new_id"], codes)
        return state

    def take(self, e) -> str | None:
        """Makes a change, or says why it can't be made."""
        held = len(self.done)
        if self.mode == "overwrite_future":
            while held and self.done[held - 1][0]["at"] > e["at"]:
                held -= 1
        elif self.done and self.done[-1][0]["at"] > e["at"]:
            raise InvalidChange("the log isn't in order of time")
        back = not held and self.newest is not None and e["at"] < (self.cut or self.newest)
        if e["op"] not in ("under", "over", "delete"):
            return f"unknown change {e['op']!r}"
        if self.first is None or e["at"] < self.first:
            return "no version is valid then"
        if back and self.mode == "append":
            return "a version starts later"
        state = self.at_time(e["at"]) if back else self._back_to(held)
        if e["target"] not in state.slot:
            return f"no class {e['target']!r}"
        if e["op"] != "delete" and (not e["new_id"] or e["new_id"] in state.slot):
            return f"new id {e['new_id']!r} is missing or exists"
        codes = state.of(e["target"])
        if e["op"] == "delete" and codes[2] == 1 and self.children(e["at"] if back else self.cut, self.done[:held]) != 1:
            return "a root goes only if it has one child"
        del self.done[held:]
        if back:
            self.cut, self.kept = e["at"], [(0, state.copy())]
        while self.kept and self.kept[-1][0] > held:
            self.kept.pop()
        state.do(e["op"], e["target"], e["new_id"], codes)
        self.state = state
        self.done.append((e, codes))
        if self.kept and len(self.done) - self.kept[-1][0] >= self.every:
            self.kept.append((len(self.done), state.copy()))
        return None


def resolve(base: DataFrame, log: DataFrame, mode: str = "append", on_invalid: str = "error") -> Resolved:
    """Decides each entry of a log on the driver, hierarchy by hierarchy, following only classes that the log names.

    The log and the codes of the classes it names come to the driver: changes, never resources or whole hierarchies. In
    mode "overwrite_future" entries come in order of arrival, and each drops what arrived earlier but starts later. Entries
    without ontology belong to the only hierarchy of the relation.
    """
    spark = base.sparkSession
    order = ["seq"] if mode == "overwrite_future" else ["at", "seq"]
    entries = log.orderBy(*order).select("ontology", "seq", "op", "target", "new_id", "at").collect()
    bounds = {r["ontology"]: (r["f"], r["n"]) for r in base.groupBy("ontology").agg(F.min("valid_from").alias("f"), F.max("valid_from").alias("n")).collect()}  # a row a hierarchy
    named: dict[str, set[str]] = {o: set() for o in bounds}
    only = next(iter(bounds)) if len(bounds) == 1 else None
    homes = [e["ontology"] or only for e in entries]
    for o, e in zip(homes, entries):
        named.setdefault(o, set()).update(c for c in (e["target"], e["new_id"]) if c)
    wanted = spark.createDataFrame([(o, c) for o, ids in named.items() if o for c in ids], "ontology string, class_id string")
    if len(entries) <= 500_000:
        wanted = F.broadcast(wanted)  # at most two ids an entry
    count: dict[str, int] = {}
    for o in homes:
        count[o] = count.get(o, 0) + 1

    def followed(tree: DataFrame) -> dict[str, Followed]:
        rows: dict[str, list] = {o: [] for o in named}
        for r in current(tree).join(wanted, ["ontology", "class_id"]).select("ontology", "class_id", "pre", "post", "lev").collect():
            rows[r["ontology"]].append(r)
        return {o: Followed([r["class_id"] for r in rs], np.array([[r["pre"], r["post"], r["lev"]] for r in rs], np.int64).reshape(len(rs), 3)) for o, rs in rows.items()}

    now, folds = followed(base), {}
    for o in named:
        own = base.filter(F.col("ontology") == o)
        folds[o] = Fold(now[o], *bounds.get(o, (None, None)), mode, count.get(o, 0), lambda at, own=own, o=o: followed(cut_back(own, at))[o], lambda at, done, own=own, o=o: _root_children(own if at is None else cut_back(own, at), o, done))
    out = Resolved()
    for o, e in zip(homes, entries):
        reason = folds[o].take(e) if o in bounds else f"no hierarchy {e['ontology']!r}"
        if reason:
            if on_invalid == "error":
                raise InvalidChange(f"change {e['seq']}: {reason}")
            out.skipped.append((e["seq"], reason))
    for o, fold in folds.items():
        if fold.cut is not None:
            out.cut[o] = fold.cut
        for e, codes in fold.done:
            out.add(o, e, codes)
    return out


def _root_children(base: DataFrame, ontology: str, done: list[tuple]) -> int:
    """Classes of level 2 after some changes: one pass, only when a root is to go."""
    made = Resolved()
    for e, codes in done:
        made.add(ontology, e, codes)
    return current(_replayed(base, made)).filter("lev = 2").count()


_SCHEMA = pa.schema([("ontology", pa.string()), ("class_id", pa.string()), ("pre", pa.int64()), ("post", pa.int64()), ("lev", pa.int32()), ("valid_from", pa.timestamp("us")), ("valid_to", pa.timestamp("us"))])


def replay(base: DataFrame, log: DataFrame, mode: str = "append", on_invalid: str = "error") -> DataFrame:
    """The history after all changes of a log: what repeated ``apply`` gives, in one narrow pass over all hierarchies.

    The resolved changes are sent out (a few numbers each); every task follows its own classes through all changes of
    their hierarchy and emits a row whenever codes differ at a new time. No shuffle, and no job or lineage for each change.
    """
    done = resolve(base, log, mode, on_invalid)
    return _replayed(_cut(base, done.cut), done)


def rebase(base: DataFrame, log: DataFrame, change: DataFrame, on_invalid: str = "skip") -> DataFrame:
    """A retroactive change that keeps the later ones: the log with it, made anew in order of time."""
    return replay(base, log.unionByName(change), "append", on_invalid)


def cut_back(tree: DataFrame, at) -> DataFrame:
    """The history as if nothing had changed after ``at``: what is valid then goes on to the open end."""
    end = F.when(F.col("valid_to") > ts(at), F.expr(UC_SQL)).otherwise(F.col("valid_to"))
    return tree.filter(F.col("valid_from") <= ts(at)).withColumn("valid_to", end)


def _cut(tree: DataFrame, cuts: dict[str, datetime]) -> DataFrame:
    """Some hierarchies cut back, each to its own time."""
    out = tree.filter(~F.col("ontology").isin(list(cuts))) if cuts else tree
    for o, at in cuts.items():
        out = out.unionByName(cut_back(tree.filter(F.col("ontology") == o), at))
    return out


def seeded(base: DataFrame, done: Resolved) -> DataFrame:
    """The open rows of a relation with k = -1, and a row for each class that comes in, with the number of its change."""
    spark = base.sparkSession
    seeds = [(o, i, *evolve.new_codes(op, Target(*c)), at, UC, k) for k, (o, op, c, i, at) in enumerate(zip(done.ontology, done.op, done.codes, done.new_id, done.at)) if op != "delete"]
    return current_rows(base).withColumn("k", F.lit(-1)).unionByName(spark.createDataFrame(seeds, TREE + ", k int"))


def carried(done: Resolved, ontology: str, ids: np.ndarray, codes: list[np.ndarray], first: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Carries classes of one hierarchy through its changes, in place; after each: (number, born, dead)."""
    born, dead = first < 0, np.zeros(len(ids), bool)
    for k, (o, op, target) in enumerate(zip(done.ontology, done.op, done.codes)):
        if o != ontology:
            continue
        live = np.flatnonzero(born & ~dead)
        part = [c[live] for c in codes]
        _step(op, *target, *part)
        for c, x in zip(codes, part):
            c[live] = x
        if op == "delete":
            dead[live[ids[live] == done.target[k]]] = True
        born |= first == k
        yield k, born, dead


def _replayed(base: DataFrame, done: Resolved, most: int = 200_000) -> DataFrame:
    sent = base.sparkSession.sparkContext.broadcast(done)

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        log = sent.value
        days = [np.datetime64(t.replace(tzinfo=None), "us") for t in log.at]
        last = {(o, d): k for k, (o, d) in enumerate(zip(log.ontology, days))}  # changes of one time make one version
        uc = np.datetime64(UC, "us")
        for whole in batches:
            homes = np.array(whole.column(0).to_pylist(), object)
            for ontology in dict.fromkeys(homes.tolist()):
                batch = whole.filter(pa.array(homes == ontology))
                ids = np.array(batch.column(1).to_pylist(), object)
                codes = [batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (2, 3, 4)]
                since = batch.column(5).to_numpy(zero_copy_only=False).astype("datetime64[us]").copy()
                first = batch.column(7).to_numpy(zero_copy_only=False)
                shown = np.stack(codes, 1)
                out: list[tuple] = []
                told = 0

                def rows(out: list[tuple], batch: pa.RecordBatch) -> pa.RecordBatch:
                    at = pa.array(np.concatenate([o[0] for o in out]))
                    c, start, end = (np.concatenate([o[i] for o in out]) for i in (1, 2, 3))
                    return pa.RecordBatch.from_arrays(
                        [batch.column(0).take(at), batch.column(1).take(at), pa.array(c[:, 0]), pa.array(c[:, 1]), pa.array(c[:, 2].astype(np.int32)),
                         pa.array(start, pa.timestamp("us")), pa.array(end, pa.timestamp("us"))],
                        schema=_SCHEMA,
                    )

                for k, born, dead in carried(log, ontology, ids, codes, first):
                    new = np.flatnonzero(first == k)
                    for j in range(3):
                        shown[new, j] = codes[j][new]
                    if last[(ontology, days[k])] != k:
                        continue
                    differs = (shown[:, 0] != codes[0]) | (shown[:, 1] != codes[1]) | (shown[:, 2] != codes[2])
                    changed = np.flatnonzero(born & (dead | differs) & (since < uc))
                    closing = changed[since[changed] < days[k]]
                    if len(closing):
                        out.append((closing, shown[closing], since[closing], np.full(len(closing), days[k])))
                        told += len(closing)
                    for j in range(3):
                        shown[changed, j] = codes[j][changed]
                    since[changed] = days[k]
                    since[changed[dead[changed]]] = uc  # told once
                    if told > most:
                        yield rows(out, batch)
                        out, told = [], 0
                rest = np.flatnonzero(since < uc)  # all are born by now, and the dead are told
                out.append((rest, shown[rest], since[rest], np.full(len(rest), uc)))
                yield rows(out, batch)

    kept = base.filter(F.col("valid_to") != F.expr(UC_SQL))
    return conform(kept, TREE).unionByName(seeded(base, done).mapInArrow(fold, TREE))


def current_rows(tree: DataFrame) -> DataFrame:
    return conform(tree.filter(F.col("valid_to") == F.expr(UC_SQL)), TREE)


def versions(tree: DataFrame) -> DataFrame:
    """(version, valid_from, valid_to): the stretches of time over which nothing changes."""
    points = tree.select(F.col("valid_from").alias("at")).unionByName(tree.select(F.col("valid_to").alias("at"))).distinct()
    w = Window.orderBy("at")  # change points: few beside rows
    out = points.withColumn("valid_to", F.lead("at").over(w)).withColumn("version", F.row_number().over(w))
    return out.filter("valid_to is not null").select("version", F.col("at").alias("valid_from"), "valid_to")


def version_sizes(tree: DataFrame) -> DataFrame:
    """(ontology, version, valid_from, classes): rows that a full copy of each version takes.

    A row counts from its start and no more from its end, so the sizes are running sums over the change points; no row is
    repeated for the versions it is in."""
    step = tree.select("ontology", F.col("valid_from").alias("at"), F.lit(1).alias("d")).unionByName(tree.select("ontology", F.col("valid_to").alias("at"), F.lit(-1).alias("d")))
    per = step.groupBy("ontology", "at").agg(F.sum("d").alias("d"))
    w = Window.partitionBy("ontology").orderBy("at")  # change points: few beside rows
    out = per.select("ontology", F.row_number().over(w).alias("version"), F.col("at").alias("valid_from"), F.sum("d").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("classes"), F.lead("at").over(w).alias("next"))
    return out.filter("next is not null").drop("next")


def diff(tree: DataFrame, one, two, moves: bool = False) -> DataFrame:
    """(ontology, class_id, change): added, removed, or recoded between two times; with ``moves``, moved where the parent is
    another one (which is told in place of recoded)."""
    snaps = [snapshot(tree, t) for t in (one, two)]
    a, b = (s.select("ontology", "class_id", F.struct("pre", "post", "lev").alias(n)) for s, n in zip(snaps, ("a", "b")))
    kind = F.when(F.col("a").isNull(), "added").when(F.col("b").isNull(), "removed").when(F.col("a") != F.col("b"), "recoded")
    out = a.join(b, ["ontology", "class_id"], "full").select("ontology", "class_id", kind.alias("change"))
    if moves:
        p, q = (nav.parents(s).withColumnRenamed("parent_id", n) for s, n in zip(snaps, ("p", "q")))
        other = p.join(q, ["ontology", "class_id"]).filter(~F.col("p").eqNullSafe(F.col("q"))).select("ontology", "class_id", F.lit("moved").alias("moved"))
        out = out.join(other, ["ontology", "class_id"], "left").select("ontology", "class_id", F.coalesce("moved", "change").alias("change"))
    return out.filter("change is not null")


def coalesced(tree: DataFrame) -> DataFrame:
    return coalesce(tree, ["ontology", "class_id", "pre", "post", "lev"])


_BLOCK = 4096  # codes that a task looks at in one go


def misplaced(rows: np.ndarray, side: int, lo: int) -> tuple[np.ndarray, np.ndarray]:
    """Periods in which codes from ``lo`` on don't fit their neighbours; rows are pre, post, lev, start, end.

    ``side`` is 0 for preorder, 1 for postorder. Whoever has a code above 1 needs one with the code below all the time, and
    none may have the same: so codes are 1 to n. In preorder a leaf is followed by a class of its level or above, any other
    class by one of the next level; in postorder a class is preceded by one of the next level, or is a leaf that no class
    above precedes. Both orders of a tree are like that, and codes whose orders both are like that belong to a tree.
    """
    order = np.lexsort((rows[3], rows[side]))
    pre, post, lev, start, end = rows = rows[:, order]
    key, below = rows[side], post - pre + lev - 1
    first = (key == 1) != (lev == 1) if side == 0 else (key == 1) & (below != 0)
    wrong = (key < 1) | (lev < 1) | (below < 0) | first
    twice = np.flatnonzero((key[1:] == key[:-1]) & (start[1:] < end[:-1]))
    if len(twice):  # what their neighbours are is open
        wrong |= np.isin(key, np.concatenate([key[twice] + k for k in (-1, 0, 1)]))
    times, rank = np.unique(start, return_inverse=True)
    place = lambda k: (k - lo) * (len(times) + 1) + rank
    own = place(key)
    i = np.searchsorted(own, place(key - 1), "right") - 1  # who has the code below at one's start
    j = np.searchsorted(own, place(key + 1), "left") - 1  # who has had the code above since before
    a, b = (i >= 0) & (key[i] == key - 1) & (end[i] > start), (j >= 0) & (key[j] == key + 1) & (end[j] > start)
    x, y = np.concatenate([i[a], np.flatnonzero(b)]), np.concatenate([np.flatnonzero(a), j[b]])
    since, until = np.maximum(start[x], start[y]), np.minimum(end[x], end[y])
    fits = np.where(below[x] > 0, lev[y] == lev[x] + 1, lev[y] <= lev[x]) if side == 0 else np.where(below[y] > 0, lev[y] == lev[x] - 1, lev[y] >= lev[x])
    met = np.zeros(len(key), np.int64)
    np.add.at(met, y, until - since)
    wrong |= (key > lo) & (key > 1) & (met != end - start)
    return np.concatenate([start[wrong], since[~fits]]), np.concatenate([end[wrong], until[~fits]])


def suspect_periods(tree: DataFrame, flush: int = 2_000_000) -> DataFrame:
    """(ontology, valid_from, valid_to): where codes may be wrong; everywhere else they are right.

    Rows go packed to blocks of preorder and of postorder codes, with the first of the next block; no row is repeated for
    the versions it is in, and no task holds a version."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[np.ndarray]] = {}
        size = 0

        def packed() -> Iterator[pa.RecordBatch]:
            for o, parts in held.items():
                rows = np.concatenate(parts, axis=1)
                for side in (0, 1):
                    border = np.flatnonzero(rows[side] % _BLOCK == 0)
                    at, block = np.concatenate([np.arange(rows.shape[1]), border]), rows[side] // _BLOCK
                    block = np.concatenate([block, block[border] - 1])
                    order = np.argsort(block, kind="stable")
                    own = block[order]
                    cut = np.concatenate([[0], np.flatnonzero(own[1:] != own[:-1]) + 1, [len(own)]])
                    for lo in range(0, len(cut) - 1, 16):
                        pieces = [(int(own[cut[k]]), rows[:, at[order[cut[k] : cut[k + 1]]]].tobytes()) for k in range(lo, min(lo + 16, len(cut) - 1))]
                        n = len(pieces)
                        yield pa.RecordBatch.from_arrays([pa.array([o] * n), pa.array([side] * n, pa.int32()), pa.array([k for k, _ in pieces], pa.int64()), pa.array([d for _, d in pieces], pa.binary())], names=["ontology", "side", "block", "data"])

        for batch in batches:
            homes = batch.column(0)
            rows = np.stack([batch.column(k).to_numpy(zero_copy_only=False).astype("datetime64[us]" if k > 3 else np.int64).astype(np.int64) for k in range(1, 6)])
            for o in homes.unique().to_pylist():
                mine = np.asarray(pc.equal(homes, o).to_numpy(zero_copy_only=False), bool)
                held.setdefault(o, []).append(rows if mine.all() else rows[:, mine])
            size += batch.num_rows
            if size > flush:
                yield from packed()
                held, size = {}, 0
        yield from packed()

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, parts = None, []

        def told() -> pa.RecordBatch:
            o, side, block = now
            found = misplaced(np.concatenate(parts, axis=1), side, block * _BLOCK)
            both = np.unique(np.stack(found), axis=1)
            return pa.RecordBatch.from_arrays([pa.array([o] * both.shape[1], pa.string()), *[pa.array(c.astype("datetime64[us]"), pa.timestamp("us")) for c in both]], names=["ontology", "valid_from", "valid_to"])

        for batch in batches:
            for *key, data in zip(*(batch.column(k).to_pylist() for k in range(4))):
                if key != now and parts:
                    yield told()
                    parts = []
                now = key
                parts.append(np.frombuffer(data, np.int64).reshape(5, -1))
        if parts:
            yield told()

    zero = [F.coalesce(c, F.lit(0)).alias(c) for c in ("pre", "post", "lev")]
    rows = tree.filter("ontology is not null and valid_from < valid_to").select("ontology", *zero, "valid_from", "valid_to")
    key = ["ontology", "side", "block"]
    sent = rows.mapInArrow(pack, "ontology string, side int, block long, data binary").repartition(*key).sortWithinPartitions(*key)
    return sent.mapInArrow(look, "ontology string, valid_from timestamp_ntz, valid_to timestamp_ntz")


def suspect_classes(tree: DataFrame) -> DataFrame:
    """(ontology, class_id) of classes with overlapping periods: rows that follow each other in a file and in time are put
    together before they are sent out by class."""

    def chained(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            o, c, f, t = batch.columns
            f, t = (x.to_numpy(zero_copy_only=False).astype("datetime64[us]") for x in (f, t))
            same = np.ones(batch.num_rows - 1, bool)
            for x in (o, c):
                same &= np.asarray(pc.fill_null(pc.equal(x[1:], x[:-1]), False).to_numpy(zero_copy_only=False), bool)
            same &= (t[:-1] == f[1:]) & (f[:-1] <= t[:-1]) & (f[1:] <= t[1:])
            head, tail = np.concatenate([[True], ~same]), np.concatenate([~same, [True]])
            mask = pa.array(head)
            yield pa.RecordBatch.from_arrays([o.filter(mask), c.filter(mask), pa.array(f[head], pa.timestamp("us")), pa.array(t[tail], pa.timestamp("us"))], names=["ontology", "class_id", "valid_from", "valid_to"])

    pieces = tree.select("ontology", "class_id", "valid_from", "valid_to").mapInArrow(chained, "ontology string, class_id string, valid_from timestamp_ntz, valid_to timestamp_ntz")
    w = Window.partitionBy("ontology", "class_id").orderBy("valid_from", "valid_to")
    return pieces.withColumn("_end", F.lag("valid_to").over(w)).filter("_end > valid_from").select("ontology", "class_id").distinct()


def violations(tree: DataFrame) -> DataFrame:
    """(rule, ontology, class_id, valid_from) of what breaks an invariant, in any version of any hierarchy.

    Periods must not be empty, nor overlap for one class; pre and post must each be a permutation of 1 to n; and the
    ancestors of a class must number its level less one. The last holds if, level by level in preorder, post grows, and
    the last class of the level above that starts before a class ends after it. Classes and versions where something may be
    wrong are found first, exactly and without a copy of each version; only these are then looked at in whole.
    """
    row = lambda rule, df, at="valid_from", c="class_id": df.select(F.lit(rule).alias("rule"), "ontology", (F.col(c) if c else F.lit(None).cast("string")).alias("class_id"), F.col(at).alias("valid_from"))
    out = row("empty period", tree.filter("valid_from >= valid_to"))
    twice = staged(suspect_classes(tree), "suspect-classes")
    if not twice.isEmpty():
        named = twice.select(F.col("ontology").alias("_o"), F.col("class_id").alias("_c"))
        own = tree.join(named, F.col("ontology").eqNullSafe(F.col("_o")) & F.col("class_id").eqNullSafe(F.col("_c")), "left_semi")
        w = Window.partitionBy("ontology", "class_id").orderBy("valid_from", "valid_to")
        out = out.unionByName(row("overlapping periods", own.withColumn("_end", F.lag("valid_to").over(w)).filter("_end > valid_from")))
    periods = staged(suspect_periods(tree).distinct(), "suspect-periods")
    if periods.isEmpty():
        return out
    points = tree.select("ontology", F.col("valid_from").alias("v")).unionByName(tree.select("ontology", F.col("valid_to").alias("v"))).distinct()
    held = periods.select(F.col("ontology").alias("_o"), F.col("valid_from").alias("_f"), F.col("valid_to").alias("_t"))
    points = points.join(held, (F.col("ontology") == F.col("_o")) & (F.col("_f") <= F.col("v")) & (F.col("v") < F.col("_t")), "left_semi")
    per = tree.join(points, "ontology").filter((F.col("valid_from") <= F.col("v")) & (F.col("v") < F.col("valid_to"))).select("ontology", "class_id", "pre", "post", "lev", "v")
    sums = per.groupBy("ontology", "v").agg(F.count(F.lit(1)).alias("n"), *[f(c).alias(f"{c}_{k}") for c in ("pre", "post") for k, f in (("d", F.count_distinct), ("lo", F.min), ("hi", F.max))])
    for c in ("pre", "post"):
        out = out.unionByName(row(f"{c} is no permutation", sums.filter(f"n != {c}_d or {c}_lo != 1 or {c}_hi != n"), "v", None))
    both = per.select("ontology", "v", "pre", "post", "class_id", F.col("lev").alias("pair"), F.lit(None).cast("bigint").alias("up")).unionByName(
        per.select("ontology", "v", "pre", F.lit(None).cast("bigint").alias("post"), F.lit(None).cast("string").alias("class_id"), (F.col("lev") + 1).alias("pair"), F.col("post").alias("up"))
    )
    w = Window.partitionBy("ontology", "v", "pair").orderBy("pre").rowsBetween(Window.unboundedPreceding, -1)
    seen = both.withColumns({"_up": F.last("up", ignorenulls=True).over(w), "_before": F.last("post", ignorenulls=True).over(w)}).filter("class_id is not null")
    bad = seen.filter("pair < 1 or (pair > 1 and (_up is null or _up < post)) or _before > post or (pair = 1 and pre != 1)")
    return out.unionByName(row("level is not the number of ancestors and one", bad, "v"))


def new_id(*parts: str):
    """A fresh class id from the key of its log entry: the same on every attempt."""
    return F.concat(F.lit("X"), F.substring(F.sha2(F.concat_ws("/", *parts), 256), 1, 16))
