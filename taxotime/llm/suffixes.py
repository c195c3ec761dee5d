"""Repeated passages by a sparse suffix array over words.

Suffixes are kept only where a run of ``seed`` words has the least hash of some window, so any two copies of a passage
of at least ``length`` words keep suffixes at the same places in it. First the hashes of kept places are counted over the
corpus; a table of those met more than once, sized by their number, goes out. Then each place that may be repeated takes
along the words behind it and before it. Suffixes are sorted and compared with their neighbours, which tells how far any two
agree to the right; the words before them, read backwards, are sorted and compared in the same way, which extends matches
to the left. Two places have a passage in common if right and left agree far enough together. Inside a batch one witness of
each different surrounding goes on, so a passage that a third of the corpus holds is a few rows of a batch, and where
suffixes of one beginning meet, they are thinned out to witnesses as they come. The union over places is exactly the set of
words that stand in some ``length``-word passage that occurs twice or more. Words are compared by 48 bits of their hash.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import mix, slices, staged, summed_blocks, text_buffer, token_hashes, tokens, trim

_BITS = (1 << 20, 1 << 29)  # of the table of repeated places: least and most (64 MB)
_BLOCKS = 32
_MANY = 30_000  # places looked at together: some 17 MB of words around them
_STEP = np.uint64(0xD6E8FEB86659FD93)


def _sliding(x: np.ndarray, width: int, least: bool) -> np.ndarray:
    """Least (or greatest) of each ``width`` neighbours, by doubling."""
    op = np.minimum if least else np.maximum
    have = 1
    while have * 2 <= width:
        x = op(x[:-have], x[have:])
        have *= 2
    rest = width - have
    return op(x[: len(x) - rest], x[rest:]) if rest else x


def _runs(h: np.ndarray, width: int) -> np.ndarray:
    """A hash of each run of ``width`` words, by doubling of powers in place of prefix sums."""
    out = np.zeros(max(len(h) - width + 1, 0), np.uint64)
    for j in range(width):
        out = out * _STEP + h[j : j + len(out)]
    return mix(out)


def places(h: np.ndarray, seed: int, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(positions, hashes) of the kept suffixes of a text's word hashes. Places that tie for least are all kept."""
    if len(h) < length:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    g = _runs(h, seed)
    width = length - seed + 1
    low = _sliding(g, width, True)
    pad = np.zeros(width - 1, np.uint64)
    best = _sliding(np.concatenate([pad, low, pad]), width, False)
    at = np.flatnonzero(best == g)
    return at, g[at]


class Contexts:
    """The words around places: to the right as they stand, to the left backwards, six bytes each, zeros beyond a text; and how
    many there are on both sides."""

    def __init__(self, right: np.ndarray, left: np.ndarray, have: np.ndarray):
        self.right, self.left, self.have = right, left, have

    @classmethod
    def around(cls, h: np.ndarray, at: np.ndarray, seed: int, length: int) -> Contexts:
        before = length - seed
        padded = np.zeros(len(h) + before + length, ">u8")
        padded[before : before + len(h)] = np.maximum(h >> np.uint64(16), 1)
        cells = padded.view(np.uint8).reshape(-1, 8)[:, 2:]
        right = cells[at[:, None] + before + np.arange(length)]
        left = cells[at[:, None] + before - 1 - np.arange(before)]
        have = np.stack([np.minimum(at, before), np.minimum(len(h) - at, length)], 1).astype(np.uint8)
        return cls(right, left, have)

    @classmethod
    def joined(cls, parts: list[Contexts]) -> Contexts:
        return cls(*(np.concatenate([getattr(p, n) for p in parts]) for n in ("right", "left", "have")))

    @classmethod
    def unpacked(cls, col: pa.Array, seed: int, length: int) -> Contexts:
        r, l = length * 6, (length - seed) * 6
        flat = np.frombuffer(b"".join(col.to_pylist()), np.uint8).reshape(len(col), r + l + 2)
        return cls(flat[:, :r].reshape(-1, length, 6), flat[:, r : r + l].reshape(-1, length - seed, 6), flat[:, r + l :])

    def packed(self, rows: np.ndarray) -> pa.Array:
        n = len(rows)
        flat = np.concatenate([self.right[rows].reshape(n, -1), self.left[rows].reshape(n, -1), self.have[rows]], 1)
        ends = np.arange(n + 1, dtype=np.int32) * np.int32(flat.shape[1] if n else 0)
        return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(ends.tobytes()), pa.py_buffer(flat.tobytes())])

    def take(self, rows: np.ndarray) -> Contexts:
        return Contexts(self.right[rows], self.left[rows], self.have[rows])

    def __len__(self) -> int:
        return len(self.have)


def _sorted(words: np.ndarray, have: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, common): rows of words in order, and how many words each has in common with the one before it."""
    n, width, _ = words.shape
    flat = np.ascontiguousarray(words).reshape(n, -1)
    order = np.argsort(flat.view(f"V{flat.shape[1]}").ravel(), kind="stable")
    same = (words[order[1:]] == words[order[:-1]]).all(2)
    common = np.where(same.all(1), width, same.argmin(1))
    return order, np.concatenate([[0], np.minimum(common, np.minimum(have[order[1:]], have[order[:-1]]))])[:n]


def _agree(c: Contexts, length: int) -> tuple[np.ndarray, np.ndarray]:
    """For each place and each number of words before it, whether another place has the same passage around it; and which
    places are the first with all their words."""
    n, before = len(c), c.left.shape[1]
    right, to_right = _sorted(c.right, c.have[:, 1].astype(np.int64))
    left, to_left = _sorted(c.left, c.have[:, 0].astype(np.int64))
    out = np.zeros((n, before + 1), bool)

    def runs(order: np.ndarray, common: np.ndarray, least: int) -> np.ndarray:
        made = np.empty(n, np.int64)
        made[order] = np.cumsum(common < least)
        return made

    for o in range(before + 1):
        fit = np.flatnonzero((c.have[:, 0] >= o) & (c.have[:, 1] >= length - o))
        if len(fit) > 1:
            key = (runs(right, to_right, length - o)[fit] << 32) | runs(left, to_left, o)[fit]
            out[fit, o] = _twice(key)
    whole = (runs(right, to_right, length) << 32) | runs(left, to_left, before)
    whole = np.where(c.have.astype(int).sum(1) == length + before, whole, -1 - np.arange(n))
    first = np.zeros(n, bool)
    first[np.unique(whole, return_index=True)[1]] = True
    return out, first


def _texts(batch: pa.RecordBatch, column: int) -> Iterator[tuple[int, np.ndarray]]:
    """(row, word hashes) of each text of a batch."""
    data, offsets = text_buffer(batch.column(column))
    for lo, hi in slices(offsets):
        part, bounds = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        starts, ends = tokens(part, bounds)
        h = token_hashes(part, starts, ends)
        cut = np.searchsorted(starts, bounds)
        for row in range(lo, hi):
            yield row, h[cut[row - lo] : cut[row - lo + 1]]


def _twice(keys: np.ndarray) -> np.ndarray:
    """Which values are there twice or more: sorted, and compared with their neighbours."""
    order = np.argsort(keys)
    same = keys[order][1:] == keys[order][:-1]
    out = np.zeros(len(keys), bool)
    out[order[1:][same]] = True
    out[order[:-1][same]] = True
    return out


def _spans(pos: np.ndarray, agree: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(index, start, end) of what the agreeing alignments of each place cover together."""
    hit = np.flatnonzero(agree.any(1))
    first = agree[hit].argmax(1)
    last = agree.shape[1] - 1 - agree[hit][:, ::-1].argmax(1)
    return hit, pos[hit] - last, pos[hit] - first + length


def repeated(docs: DataFrame, length: int = 50, seed: int = 8) -> DataFrame:
    """(doc_id, start, end): maximal runs of words [start, end) all inside repeated passages of ``length`` words or more.

    Words are parted by ASCII white space and compared byte by byte; passages repeat across documents or inside one.
    Null, empty and short texts have none. Rows are told apart, so rows that repeat a doc_id count as two texts; their
    spans are given under the same id. An empty table gives an empty result; other columns are left behind.
    """
    base = docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.coalesce(docs["text"], F.lit("")).alias("text"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [places(h, seed, length)[1] for _, h in _texts(batch, 0)]
            keys, n = np.unique(np.concatenate([np.zeros(0, np.uint64), *found]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n)], names=["seed", "n"])

    counts = base.select("text").mapInArrow(count, "seed long, n long").groupBy("seed").agg(F.sum("n").alias("n"))
    often = staged(counts.filter("n > 1").select("seed"), "seeds")
    bits = min(max(1 << (16 * often.count()).bit_length(), _BITS[0]), _BITS[1])

    def mark(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        table = np.zeros(bits // 8, np.uint8)
        for pdf in batches:
            at = (pdf["seed"].to_numpy().view(np.uint64) & np.uint64(bits - 1)).astype(np.int64)
            np.bitwise_or.at(table, at >> 3, np.uint8(1) << (at & 7).astype(np.uint8))
        parts = np.array_split(table, _BLOCKS)
        yield pd.DataFrame({"block": range(_BLOCKS), "part": TaskContext.get().partitionId() % 512, "cells": [p.tobytes() for p in parts]})

    rows = summed_blocks(often.mapInPandas(mark, "block int, part int, cells binary"), np.bitwise_or, np.uint8)
    empty = np.array_split(np.zeros(bits // 8, np.uint8), _BLOCKS)
    sent = docs.sparkSession.sparkContext.broadcast(np.concatenate([rows.get(k, empty[k]) for k in range(_BLOCKS)]))
    kind = "seed long, row long, doc_id long, pos long, start long, end long, around binary"
    names = [x.split()[0] for x in kind.split(", ")]

    def batch_of(seeds, row, doc, pos, start, end, around) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(seeds, pa.int64()), row, doc, pa.array(pos, pa.int64()), pa.array(start, pa.int64()), pa.array(end, pa.int64()), around], names=names)

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        table = sent.value
        at_row = TaskContext.get().partitionId() << 36
        for batch in batches:
            ids = batch.column(0)
            held: list[tuple] = []
            size = 0
            for row, h in _texts(batch, 1):
                at, g = places(h, seed, length)
                bit = (g & np.uint64(bits - 1)).astype(np.int64)
                on = ((table[bit >> 3] >> (bit & 7).astype(np.uint8)) & 1).astype(bool)
                at, g = at[on], g[on]
                for lo in range(0, len(at), _MANY):  # a long text of one repeated word has a place at each
                    part = slice(lo, lo + _MANY)
                    held.append((np.full(len(at[part]), row), at[part], g[part], Contexts.around(h, at[part], seed, length)))
                    size += len(at[part])
                    if size > _MANY:
                        yield from settle(ids, at_row, held)
                        held, size = [], 0
            if held:
                yield from settle(ids, at_row, held)
            at_row += batch.num_rows
        trim()

    def settle(ids, at_row, held) -> Iterator[pa.RecordBatch]:
        row, pos, g = (np.concatenate(x) for x in list(zip(*held))[:3])
        around = Contexts.joined([x[3] for x in held])
        agree, first = _agree(around, length)
        hit, start, end = _spans(pos, agree, length)
        take = lambda i: ids.take(pa.array(row[i]))
        spread = mix(row[hit].astype(np.uint64) + np.uint64(at_row)).view(np.int64)
        yield batch_of(spread, pa.array(row[hit] + at_row), take(hit), np.full(len(hit), -1), start, end, pa.nulls(len(hit), pa.binary()))
        go = np.flatnonzero(first)  # what has all its words in common with an earlier place is told already
        none = np.full(len(go), -1)
        yield batch_of(g[go].view(np.int64), pa.array(row[go] + at_row), take(go), pos[go], none, none, around.packed(go))

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0
        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size < _MANY:
                continue
            t = pa.Table.from_batches(held).combine_chunks()
            key = t.column(0).to_numpy()
            change = np.flatnonzero(key != key[-1])
            cut = int(change[-1]) + 1 if len(change) else 0
            if cut:
                out, _ = compared(t.slice(0, cut))
                yield out
                t = t.slice(cut).combine_chunks()
            if t.num_rows >= _MANY // 2:  # one beginning of very many places: only witnesses are held on
                out, left = compared(t)
                yield out
                t = t.take(pa.array(left)).combine_chunks()
            held, size = t.to_batches(), t.num_rows
        if held:
            yield compared(pa.Table.from_batches(held))[0]
        trim()

    def compared(t: pa.Table) -> tuple[pa.RecordBatch, np.ndarray]:
        """Spans found among these places, with those told before; and the places that are witnesses."""
        pos = t.column(3).to_numpy()
        told = np.flatnonzero(pos < 0)
        open_ = np.flatnonzero(pos >= 0)
        hit, start, end, first = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool)
        if len(open_):
            packed = t.column(6).take(pa.array(open_))
            around = Contexts.unpacked(packed.combine_chunks() if isinstance(packed, pa.ChunkedArray) else packed, seed, length)
            agree, first = _agree(around, length)
            hit, start, end = _spans(pos[open_], agree, length)
        rows = np.concatenate([told, open_[hit]])
        starts = np.concatenate([t.column(4).to_numpy()[told], start])
        ends = np.concatenate([t.column(5).to_numpy()[told], end])
        picked = t.select([1, 2]).take(pa.array(rows)).combine_chunks()
        one = lambda c: c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c
        return pa.RecordBatch.from_arrays([one(picked.column(0)), one(picked.column(1)), pa.array(starts), pa.array(ends)], names=["row", "doc_id", "start", "end"]), open_[first]

    found = base.mapInArrow(look, kind).repartition("seed").sortWithinPartitions("seed")
    spans = staged(found.mapInArrow(meet, "row long, doc_id long, start long, end long").distinct(), "spans")
    w = Window.partitionBy("row").orderBy("start", "end")
    before = F.max("end").over(w.rowsBetween(Window.unboundedPreceding, -1))
    island = F.sum(F.when(F.col("start") <= before, 0).otherwise(1)).over(w)
    merged = spans.withColumn("island", island).groupBy("row", "doc_id", "island").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    return merged.select("doc_id", "start", "end")


def shares(docs: DataFrame, length: int = 50, seed: int = 8) -> DataFrame:
    """(doc_id, n_words, n_repeated): how many words of each document are in repeated passages."""
    spans = repeated(docs, length, seed).groupBy("doc_id").agg(F.sum(F.col("end") - F.col("start")).alias("n_repeated"))
    words = docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.regexp_count(F.coalesce(docs["text"], F.lit("")), F.lit(r"[^ \t\n\x0B\f\r]+")).cast("long").alias("n_words"))
    return words.join(spans, "doc_id", "left").select("doc_id", "n_words", F.coalesce("n_repeated", F.lit(0)).alias("n_repeated"))
