"""Toxicity by a weighted lexicon, matched by an Aho-Corasick automaton over folded text.

The lexicon is learned from labelled rows: words and word beginnings with the weight of evidence their presence gives.
Folding maps homoglyphs to Latin letters, drops invisible characters, undoes digit substitutions inside words and turns
what is no letter into a space. Exception phrases, given or learned, cancel a match they enclose. The score is a
logistic function of the summed weights, as such and per word.
"""

from __future__ import annotations

import bisect
import itertools
import math
import re
import unicodedata
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import staged, texts, trim

#: Letters of other scripts that look like Latin ones, and the Latin ones, in step. Fixed values.
LOOKALIKES = ("аесорхуіјѕԁһкмнтвгпαοερνικτυχ", "aecopxyijsdhkmhtbrnaoepviktyx")
#: Signs and digits written for letters, and the letters, in step. Fixed values.
SUBSTITUTES = ("013457@$8", "oieastasb")
_INVISIBLE = re.compile("[­​-‏⁠﻿]")
_WIDE = {ord(a): b for a, b in zip(*LOOKALIKES)}
_DIGITS = {ord(a): b for a, b in zip(*SUBSTITUTES)}
#: A run of word characters and signs with a digit or sign; it is tried where a run starts only, and walked once.
_MIXED = re.compile(r"(?<![\w@$])[^\W0-9]*+[0-9@$][\w@$]*+")
_LETTER = re.compile(r"[^\W\d_]")
_OTHER = re.compile(r"[\W\d_]+")


def fold(text: str) -> str:
    """Lower-cased words of letters, each with a space before and after; ' ' for a text without letters."""
    if not text.isascii():
        text = _INVISIBLE.sub("", unicodedata.normalize("NFKC", text))
        text = text.lower().translate(_WIDE)
    else:
        text = text.lower()
    text = _MIXED.sub(lambda m: m[0].translate(_DIGITS) if _LETTER.search(m[0]) else m[0], text)
    return " " + _OTHER.sub(" ", text).strip() + " "


@dataclass
class Lexicon:
    """``weights``: by entry; an entry starts with a space and, if it must be a whole word, ends with one."""

    weights: dict[str, float]
    exceptions: list[str] = field(default_factory=list)
    curve: tuple[float, float, float] = (-3.0, 2.0, 0.5)

    def automaton(self) -> ahocorasick.Automaton:
        out = ahocorasick.Automaton()
        for word, w in self.weights.items():
            out.add_word(word, (len(word), w))
        for phrase in self.exceptions:
            out.add_word(phrase, (len(phrase), 0.0))
        if len(out):
            out.make_automaton()
        return out


def measure(folded: str, automaton: ahocorasick.Automaton) -> tuple[float, int]:
    """(sum of weights, words) of a folded text. Of matches that start at one place the longest counts; matches inside
    an exception phrase don't."""
    words = folded.count(" ") - 1
    if not len(automaton):
        return 0.0, max(words, 0)
    best: dict[int, tuple[int, float]] = {}
    spared: list[tuple[int, int]] = []
    for end, (size, w) in automaton.iter(folded):
        start = end - size + 1
        if w == 0.0:
            spared.append((start, end))
        elif start not in best or best[start][0] < size:
            best[start] = (size, w)
    if not spared:
        return math.fsum(w for _, w in best.values()), max(words, 0)
    # of the phrases that start at or before a match, the one that reaches furthest tells whether one encloses it
    spared.sort()
    starts, reach = [lo for lo, _ in spared], list(itertools.accumulate((hi for _, hi in spared), max))
    kept = (w for at, (size, w) in best.items() if (k := bisect.bisect_right(starts, at)) == 0 or reach[k - 1] < at + size - 1)
    return math.fsum(kept), max(words, 0)


def features(total: float, words: int) -> tuple[float, float]:
    return math.log1p(total), math.log1p(1000.0 * total / (words + 20.0))


def held_out(id_col: Column, folds: int = 5) -> Column:
    return F.crc32(id_col.cast("string").cast("binary")) % folds == 0


def learn(
    docs: DataFrame, labels: DataFrame, most_rows: int = 8_000, least_docs: int = 3, least_odds: float = 2.5, most_entries: int = 4_000,
    exceptions: list[str] | None = None,
) -> Lexicon:
    """Learns lexicon, exceptions and curve from at most ``most_rows`` labelled rows (half of each label, by a hash of the id).

    Rows whose crc32(doc_id) mod 5 is 0 are never seen, nor are language, source or id inputs. Null labels are ignored, of
    repeated ones the greater counts;
    with one label only, the lexicon is empty and every score is the share of label 1.
    """
    marks = labels.select(labels["doc_id"].cast("long").alias("doc_id"), labels["toxic"].cast("int").alias("toxic"))
    marks = marks.filter("doc_id is not null and toxic in (0, 1)").filter(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    order = F.xxhash64("doc_id", F.lit(5))
    picked = [marks.filter(F.col("toxic") == t).orderBy(order, "doc_id").limit(most_rows // 2) for t in (0, 1)]
    sample = picked[0].unionByName(picked[1])
    # bounded by most_rows, but for rows that repeat a doc_id; written once, read by the three passes below
    rows = staged(texts(docs).join(F.broadcast(sample), "doc_id"), "labelled")

    def look(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: Counter = Counter()
        kept = []
        for pdf in batches:
            for doc, text, toxic in zip(pdf["doc_id"], pdf["text"], pdf["toxic"]):
                folded = fold(text)
                half = doc * 2654435761 % 4294967296 >> 31
                found = set()
                words = folded.split()
                for w in set(words):
                    found.add(f" {w} ")
                    found.update(f" {w[:n]}" for n in range(4, min(len(w), 8) + 1))
                seen.update((f, half, toxic) for f in found)
                kept.append((half, toxic))
        seen.update(("", half, toxic) for half, toxic in kept)
        yield pd.DataFrame([(*k, n) for k, n in seen.items()], columns=["entry", "half", "toxic", "n"])

    counts = rows.mapInPandas(look, "entry string, half int, toxic int, n long").groupBy("entry").agg(
        *[F.sum(F.when((F.col("half") == h) & (F.col("toxic") == t), F.col("n")).otherwise(0)).alias(f"n{h}{t}") for h in (0, 1) for t in (0, 1)]
    )
    sums = counts.filter("entry = ''").first()
    if not sums or not sum(sums[f"n{h}1"] for h in (0, 1)) or not sum(sums[f"n{h}0"] for h in (0, 1)):
        share = 0.0 if not sums else float(sum(sums[f"n{h}1"] for h in (0, 1)) > 0)
        return Lexicon({}, exceptions or [], (0.0, 0.0, 6.0 * (2 * share - 1)))
    n1, n0 = sums["n01"] + sums["n11"], sums["n00"] + sums["n10"]
    both = counts.withColumns({"p": F.col("n01") + F.col("n11"), "q": F.col("n00") + F.col("n10")})
    odds = F.log((F.col("p") + 0.5) / (n1 + 1.0)) - F.log((F.col("q") + 0.5) / (n0 + 1.0))
    top = (
        both.filter(F.col("entry") != "").filter(F.col("p") >= least_docs).withColumn("w", odds).filter(F.col("w") >= least_odds)
        .orderBy(F.col("w").desc(), "entry").limit(most_entries).select("entry", "w", "p").collect()
    )
    weights = {r["entry"]: r["w"] for r in top}
    for e in sorted(weights, key=len, reverse=True):  # what a beginning says at least as strongly needs no longer entry
        if any(weights.get(e[:n], -1.0) >= weights[e] for n in range(5, len(e))):
            del weights[e]
    lexicon = Lexicon(weights, list(exceptions or []))
    lexicon.exceptions += _learned_exceptions(rows, lexicon, n1, n0)
    lexicon.curve = _fit(rows, lexicon)
    return lexicon


def _learned_exceptions(rows: DataFrame, lexicon: Lexicon, n1: int, n0: int, least: int = 5) -> list[str]:
    """Two-word phrases that hold an entry, stand in at least ``least`` sampled rows of label 0 and in none of label 1."""
    entries = tuple(lexicon.weights)

    def look(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        auto = lexicon.automaton()
        seen: Counter = Counter()
        for pdf in batches:
            for text, toxic in zip(pdf["text"], pdf["toxic"]):
                folded = fold(text)
                found = set()
                for end, (size, _) in auto.iter(folded) if entries else ():
                    start = end - size + 1
                    stop = folded.find(" ", start + 1)
                    left = folded.rfind(" ", 0, start)
                    right = folded.find(" ", stop + 1)
                    if left >= 0:
                        found.add(folded[left : stop + 1])
                    if right > 0:
                        found.add(folded[start : right + 1])
                seen.update((f, toxic) for f in found)
        yield pd.DataFrame([(*k, n) for k, n in seen.items()], columns=["phrase", "toxic", "n"])

    out = rows.mapInPandas(look, "phrase string, toxic int, n long").groupBy("phrase").agg(
        F.sum(F.col("n") * (1 - F.col("toxic"))).alias("clean"), F.sum(F.col("n") * F.col("toxic")).alias("bad")
    )
    top = out.filter((F.col("clean") >= least) & (F.col("bad") == 0)).orderBy(F.col("clean").desc(), "phrase").limit(500)
    return [r["phrase"] for r in top.collect()]


def _fit(rows: DataFrame, lexicon: Lexicon) -> tuple[float, float, float]:
    """Logistic regression of the label on the two features, by Newton steps with a small ridge."""

    def look(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        auto = lexicon.automaton()
        for pdf in batches:
            got = [features(*measure(fold(t), auto)) for t in pdf["text"]]
            yield pd.DataFrame({"a": [g[0] for g in got], "b": [g[1] for g in got], "y": pdf["toxic"]})

    pdf = rows.mapInPandas(look, "a double, b double, y int").toPandas()  # at most most_rows rows of three numbers
    x, y = np.column_stack([pdf["a"], pdf["b"], np.ones(len(pdf))]), pdf["y"].to_numpy(float)
    w, ridge = np.zeros(3), np.diag([0.5, 0.5, 0.05])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge, x.T @ (y - p) - ridge @ w)
        w += step
        if np.abs(step).max() < 1e-9:
            break
    return tuple(map(float, w))


def score(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """(doc_id, held_out, score, predicted) for each document, whole texts.

    Null and empty texts have no match and get the curve's value at zero. Null ids stay (not held out). Repeated rows
    are scored each; an empty table gives an empty one.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        auto = lexicon.automaton()
        a, b, c = lexicon.curve
        for batch in batches:
            out = []
            for text in _texts(batch.column(1)):
                f1, f2 = features(*measure(fold(text), auto))
                out.append(1 / (1 + math.exp(-max(-30.0, min(30.0, a * f1 + b * f2 + c)))))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(out, pa.float64())], names=["doc_id", "held_out", "score"])
        trim()

    base = texts(docs).withColumn("held_out", F.coalesce(held_out(F.col("doc_id")), F.lit(False)))
    scored = base.mapInArrow(run, "doc_id long, held_out boolean, score double")
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def keep_clean(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """The rows of ``docs``, all columns, that are not predicted toxic.

    Null and empty texts hold no match, so they stay unless the curve itself says otherwise; null and repeated ids are judged
    by their own text. An empty table gives an empty one; columns of any other names stay as they are.
    """
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        auto = lexicon.automaton()
        a, b, c = lexicon.curve
        for batch in batches:
            keep = []
            for text in _texts(batch.column(at)):
                f1, f2 = features(*measure(fold(text), auto))
                keep.append(a * f1 + b * f2 + c < 0)
            yield batch.filter(pa.array(keep, pa.bool_()))
        trim()

    return docs.mapInArrow(run, docs.schema)


def _texts(col: pa.Array) -> Iterator[str]:
    """The texts of a column, a few hundred at a time; null ones are empty."""
    for lo in range(0, len(col), 256):
        for text in col.slice(lo, 256).to_pylist():
            yield text or ""
