"""Near-duplicates among vectors: exact threshold pairs by dual traversal of cover trees.

Vectors of one label and length are scaled to unit length, where cosine is a function of distance. Equal vectors are one
node with a multiplicity. A group that exceeds a block is dealt to its nearest pivots; a vector also visits the blocks
whose covering radius could hold a partner. Blocks are cut into pieces of bounded size, and any two pieces that may hold
pairs meet in a task. There each piece is a cover tree: balls whose radius halves from level to level, nested in their
parents. Two trees are walked together; a pair of nodes is left as soon as the distance of their centres exceeds both
covering radii and the threshold. What remains is compared exactly, in double precision. Counts and one spanning link
for each joined vector leave a task, never all pairs.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import staged
from .components import components

_LEAF = 64  # points that are no longer split
_BALL = 8  # points that make a ball worth a node
_BATCH = 512  # points of a leaf of loose points


@dataclass
class Node:
    centre: np.ndarray
    radius: float
    points: np.ndarray | None  # of a leaf
    children: list[Node] = field(default_factory=list)


def build(unit: np.ndarray, points: np.ndarray, centre: np.ndarray, radius: float | None = None) -> Node:
    """A tree over ``points``. Each level covers them by balls of half the radius; points that no ball of some size
    takes stay at the level in leaves of their own, which keeps the tree small where vectors spread evenly."""
    away = distance(unit[points], centre)
    covering = float(away.max()) if len(points) else 0.0
    node = Node(centre, covering, None)
    if len(points) <= _LEAF or covering < 1e-9:
        for lo in range(0, len(points), _BATCH):
            node.children.append(Node(centre, covering, points[lo : lo + _BATCH]))
        return node
    radius = covering if radius is None else min(radius, covering)
    half, left, misses, loose = radius / 2, points, 0, []
    while len(left) and misses < 64:
        c = unit[left[0]]
        near = distance(unit[left], c) <= half
        if near.sum() >= _BALL:
            node.children.append(build(unit, left[near], c, half))
            misses = 0
        else:
            loose.append(left[near])
            misses += 1
        left = left[~near]
    rest = np.concatenate([*loose, left]) if loose or len(left) else left
    for lo in range(0, len(rest), _BATCH):
        part = rest[lo : lo + _BATCH]
        node.children.append(Node(centre, float(distance(unit[part], centre).max()), part))
    return node


def distance(rows: np.ndarray, centre: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(2.0 - 2.0 * (rows @ centre), 0.0))


def dual(a: Node, b: Node, reach: float) -> Iterator[tuple[np.ndarray, np.ndarray, bool]]:
    """Leaf pairs that may hold pairs within ``reach``; the flag tells a leaf met with itself."""
    todo = [(a, b)]
    while todo:
        x, y = todo.pop()
        if x is not y:
            gap = math.sqrt(max(0.0, 2.0 - 2.0 * float(x.centre @ y.centre)))
            if gap > x.radius + y.radius + reach + 1e-6:
                continue
        if x.points is not None and y.points is not None:
            yield x.points, y.points, x is y
        elif x is y:
            kids = x.children
            todo.extend((kids[i], kids[j]) for i in range(len(kids)) for j in range(i, len(kids)))
        elif y.points is not None or (x.points is None and x.radius >= y.radius):
            todo.extend((k, y) for k in x.children)
        else:
            todo.extend((x, k) for k in y.children)


class Forest:
    """Union-find by smallest member."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def root(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = self.up[self.up[i]]
            i = self.up[i]
        return int(i)

    def join(self, i: int, j: int) -> None:
        a, b = self.root(i), self.root(j)
        if a != b:
            self.up[max(a, b)] = min(a, b)


def threshold_links(vecs: np.ndarray, weight: np.ndarray, first: np.ndarray, second: np.ndarray | None, cosine: float) -> tuple[np.ndarray, list[tuple[int, int]]]:
    """(weight of partners of each row, spanning links) of pairs inside ``first``, or between ``first`` and ``second``."""
    norm = np.sqrt((vecs * vecs).sum(1))
    unit = vecs / norm[:, None]
    reach = math.sqrt(2.0 - 2.0 * cosine)
    count, forest = np.zeros(len(vecs), np.int64), Forest(len(vecs))
    one = build(unit, first, unit[first[0]])
    two = one if second is None else build(unit, second, unit[second[0]])
    for p, q, same in dual(one, two, reach):
        cos = unit[p] @ unit[q].T
        hit = cos >= cosine
        edge = np.abs(cos - cosine) < 1e-12  # decided by the plain formula
        for i, j in zip(*np.nonzero(edge)):
            a, b = vecs[p[i]], vecs[q[j]]
            hit[i, j] = float((a * b).sum()) / (math.sqrt(float((a * a).sum())) * math.sqrt(float((b * b).sum()))) >= cosine
        if same:
            np.fill_diagonal(hit, False)
        if not hit.any():
            continue
        count[p] += hit @ weight[q]
        if not same:
            count[q] += hit.T @ weight[p]
        # spanning links of this part: labels of columns fall to the least one reached, until they rest
        label = np.arange(hit.shape[1])
        while True:
            low = np.where(hit, label[None, :], hit.shape[1]).min(1)
            new = np.minimum(label, np.where(hit, low[:, None], hit.shape[1]).min(0))
            if (new == label).all():
                break
            label = new
        for i in np.flatnonzero(hit.any(1)):
            forest.join(int(p[i]), int(q[low[i]]))
        for j in np.flatnonzero(hit.any(0)):
            forest.join(int(q[j]), int(q[label[j]]))
    roots = [(i, forest.root(i)) for i in np.flatnonzero(forest.up != np.arange(len(vecs)))]
    return count, [(i, r) for i, r in roots if i != r]


def link(vectors: DataFrame, cosine: float = 0.93, block: int = 4_096, most_pivots: int = 20_000, fanout: int = 2_048) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for each row of ``vectors(vec_id, embedding, label)``.

    Rows with a null label, a null, empty or zero vector, or one with null or non-finite components link with nothing;
    vectors of different lengths don't link. Rows that repeat a vec_id are rows of their own in all counts. A null vec_id
    links nothing. An empty table gives an empty one; other columns are left behind.
    """
    spark = vectors.sparkSession
    v = F.col("v")
    base = vectors.select(vectors["vec_id"].cast("long").alias("vec_id"), vectors["embedding"].cast("array<double>").alias("v"), vectors["label"].cast("string").alias("label"))
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    zero = ~F.exists(v, lambda x: x != 0.0)
    fit = F.col("label").isNotNull() & F.col("vec_id").isNotNull() & v.isNotNull() & ~F.coalesce(bad, F.lit(True)) & ~F.coalesce(zero, F.lit(True))
    # vectors are divided by their largest component, so that squares neither overflow nor vanish
    top = F.array_max(F.transform(v, lambda x: F.abs(x)))
    whole = base.withColumn("fit", F.coalesce(fit, F.lit(False)))
    fine = whole.filter("fit").select("vec_id", "label", F.when((top > 1e100) | (top < 1e-100), F.transform(v, lambda x: x / top)).otherwise(v).alias("v"))
    nodes = fine.groupBy("label", "v").agg(F.min("vec_id").alias("node"), F.count(F.lit(1)).alias("mult"))
    nodes = staged(nodes.select("node", "label", F.size("v").alias("dim"), "mult", "v"), "vectors")
    groups = staged(nodes.groupBy("label", "dim").agg(F.count(F.lit(1)).alias("n")), "groups")
    n = int(groups.agg(F.sum("n")).first()[0] or 0)
    block = max(block, n // most_pivots)  # so the pivots stay below most_pivots (and a share for chance)
    wide = groups.filter(F.col("n") > block).withColumn("k", F.least(F.ceil(F.col("n") / block), F.lit(fanout)))
    share = F.pmod(F.xxhash64("node"), F.lit(1_000_003)) / 1_000_003.0
    pivots = nodes.join(F.broadcast(wide), ["label", "dim"]).filter(share < 1.2 * F.col("k") / F.col("n")).select("label", "dim", "v")
    table: dict[tuple, np.ndarray] = {}
    for (label, dim), part in pivots.toPandas().groupby(["label", "dim"]):  # at most about 1.2 * most_pivots rows
        m = np.stack(part["v"].to_numpy())
        table[(label, int(dim))] = m / np.sqrt((m * m).sum(1))[:, None]
    sent = spark.sparkContext.broadcast(table)
    reach = math.sqrt(2.0 - 2.0 * cosine) + 1e-6

    def homes(pdf: pd.DataFrame) -> tuple[np.ndarray, list[np.ndarray | None]]:
        home, gaps = np.zeros(len(pdf), np.int64), [None] * len(pdf)
        for key, rows in pdf.groupby(["label", "dim"]).indices.items():
            p = sent.value.get((key[0], int(key[1])))
            if p is None:
                continue
            m = np.stack(pdf["v"].to_numpy()[rows])
            d = np.sqrt(np.maximum(2.0 - 2.0 * (m / np.sqrt((m * m).sum(1))[:, None]) @ p.T, 0.0))
            home[rows] = d.argmin(1)
            for r, x in zip(rows, d):
                gaps[r] = x
        return home, gaps

    def radius(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            home, gaps = homes(pdf)
            far = [0.0 if g is None else float(g[h]) for g, h in zip(gaps, home)]
            yield pd.DataFrame({"label": pdf["label"], "dim": pdf["dim"], "home": home, "far": far})

    radii = nodes.select("label", "dim", "v").mapInPandas(radius, "label string, dim int, home long, far double")
    radii = radii.groupBy("label", "dim", "home").agg(F.max("far").alias("far"), F.count(F.lit(1)).alias("n")).filter(F.col("home").isNotNull())
    many = wide.select("label", "dim")
    kept_radii = radii.join(F.broadcast(many), ["label", "dim"]).toPandas()  # a row for each pivot
    far_of = {k: dict(zip(g["home"], g["far"])) for k, g in kept_radii.groupby(["label", "dim"])}
    sent_far = spark.sparkContext.broadcast({(k[0], int(k[1])): v for k, v in far_of.items()})

    def visits(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            home, gaps = homes(pdf)
            rows, blocks, own = list(range(len(pdf))), home.tolist(), [True] * len(pdf)
            for r, (h, g) in enumerate(zip(home, gaps)):
                if g is None:
                    continue
                far = sent_far.value.get((pdf["label"].iat[r], int(pdf["dim"].iat[r])), {})
                limit = np.array([far.get(q, -10.0) for q in range(h)])  # the pair is looked at in the block of the lower number
                for q in np.flatnonzero(g[:h] <= limit + reach):
                    rows.append(r)
                    blocks.append(int(q))
                    own.append(False)
            out = pdf.iloc[rows].reset_index(drop=True)
            out["block"], out["own"] = blocks, own
            yield out[["label", "dim", "block", "own", "node", "mult", "v"]]

    kind = "label string, dim int, block long, own boolean, node long, mult long, v array<double>"
    seen = staged(nodes.mapInPandas(visits, kind), "visits")
    sizes = seen.groupBy("label", "dim", "block").agg(F.count(F.when(F.col("own"), 1)).alias("h"), F.count(F.when(~F.col("own"), 1)).alias("u"))
    piece = 2 * block if block <= 8_192 else 8_192
    dealt = seen.join(sizes, ["label", "dim", "block"])
    hs, us = F.greatest(F.ceil(F.col("h") / piece), F.lit(1)).cast("int"), F.ceil(F.col("u") / piece).cast("int")
    spread = F.xxhash64("node", F.lit(3))
    c = F.when(F.col("own"), F.pmod(spread, hs)).otherwise(hs + F.pmod(spread, F.greatest(us, F.lit(1)))).cast("int")
    dealt = dealt.withColumns({"hs": hs, "us": us}).withColumn("c", c)
    all_pieces = F.sequence(F.lit(0), F.col("hs") + F.col("us") - 1)
    meets_home = F.transform(all_pieces, lambda j: F.struct(F.least(F.col("c"), j).alias("i"), F.greatest(F.col("c"), j).alias("j")))
    meets_visit = F.transform(F.sequence(F.lit(0), F.col("hs") - 1), lambda i: F.struct(i.alias("i"), F.col("c").alias("j")))
    dealt = dealt.withColumn("task", F.explode(F.when(F.col("own"), meets_home).otherwise(meets_visit)))
    dealt = dealt.select("label", "dim", "block", F.col("task.i").alias("i"), F.col("task.j").alias("j"), "c", "node", "mult", "v")

    def task(pdf: pd.DataFrame) -> pd.DataFrame:
        i, j = int(pdf["i"].iat[0]), int(pdf["j"].iat[0])
        side = pdf["c"].to_numpy()
        first = np.flatnonzero(side == i)
        second = None if i == j else np.flatnonzero(side == j)
        if not len(first) or (second is not None and not len(second)):
            return pd.DataFrame({"a": [], "b": [], "n": []})
        ids, weight = pdf["node"].to_numpy(), pdf["mult"].to_numpy(np.int64)
        count, spans = threshold_links(np.stack(pdf["v"].to_numpy()), weight, first, second, cosine)
        got = np.flatnonzero(count)
        counts = pd.DataFrame({"a": ids[got], "b": pd.array([pd.NA] * len(got), dtype="Int64"), "n": count[got]})
        joins = pd.DataFrame({"a": [ids[x] for x, _ in spans], "b": pd.array([ids[y] for _, y in spans], dtype="Int64"), "n": 0})
        return pd.concat([counts, joins], ignore_index=True)

    found = staged(dealt.groupBy("label", "dim", "block", "i", "j").applyInPandas(task, "a long, b long, n long"), "vector-links")
    counts = found.groupBy(F.col("a").alias("node")).agg(F.sum("n").alias("links"))
    comp = components(found.filter("b is not null").select("a", "b"))
    per = nodes.join(counts, "node", "left").join(comp, "node", "left")
    per = per.select("label", "v", "mult", F.coalesce("links", F.lit(0)).alias("links"), F.coalesce("component", "node").alias("component_id"))
    rows = fine.join(per, ["label", "v"]).select("vec_id", (F.col("links") + F.col("mult") - 1).alias("n_links"), "component_id")
    alone = whole.filter("not fit").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return rows.unionByName(alone).withColumn("kept", F.col("vec_id") == F.col("component_id"))
