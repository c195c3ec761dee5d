"""Line deduplication: an exact set-similarity join over the word sets of lines.

1. How often words occur is counted over all texts, in a fixed number of cells, and sent out; any order of words common to
   all tasks is right, and this one puts rare words first.
2. Each line sends its prefix, the rarest words that any line similar enough must share one of, with position, length
   and a parity signature of its words, of more bits for longer lines. Within a batch, later copies of a line are settled
   at once and sent on as settled, so a line that fills the corpus is one row of a batch. A frequent word is split by
   classes of length, of which only neighbouring ones can match.
3. Lines that share a prefix word meet. Length, position and signature filters leave few pairs; of each line the few
   earlier partners are kept whose signatures are nearest. In a long run, a line that has found near partners is looked
   at no more, so a dense group costs little more than its size.
4. These pairs are verified on the whole word sets. A line of which no kept partner is true, though there were more, is
   looked at again with all its partners, so no match is lost.
5. A line goes if an earlier line, by (doc_id, line number), has at least the wanted Jaccard similarity.

All filters are lower bounds on how far two lines are apart, so none loses a match; lines of any length take part in the
same way. Words stand as 52-bit hashes, so two words are taken for one with a chance of 2**-52 a pair.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, from_planes, mix, planes, slices, staged, summed_blocks, text_buffer, texts, token_hashes, tokens, trim

_CELLS = 1 << 18  # of the word counts; a fixed number, 2 MB when sent out
_BLOCKS = 16
_LINES = 4_096  # lines looked at together: twelve bits beside 52 bits of a word
_HASH = np.uint64((1 << 52) - 1)
HOT = 20_000  # occurrences of a word from which its lines are split by length
_BLOCK = "block int, part int, cells binary"
_ROW = "tok long, doc long, place long, lineset long, sign binary"  # tok: word and, in twelve bits, position; place: line and length


def _line_sets(data: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Groups of lines as (row of the text, line number, bounds, words): sorted distinct 52-bit words of each line."""
    data = LOWER[data]
    starts, ends = tokens(data, offsets)
    if not len(starts):
        return
    h = token_hashes(data, starts, ends) >> np.uint64(12)
    breaks = np.flatnonzero(data == 10)
    # a line's start: the text's, or behind a line feed
    heads = np.unique(np.concatenate([offsets[:-1], breaks + 1]))
    rows = np.searchsorted(offsets, heads, "right") - 1
    of_text = np.searchsorted(heads, offsets[:-1])
    number = np.arange(len(heads)) - of_text[np.minimum(rows, len(of_text) - 1)]
    line = np.searchsorted(heads, starts, "right") - 1
    for lo in range(0, len(heads), _LINES):
        a, b = np.searchsorted(line, [lo, lo + _LINES])
        if a == b:
            continue
        key = np.sort(((line[a:b] - lo).astype(np.uint64) << np.uint64(52)) | h[a:b])
        key = key[np.concatenate([[True], key[1:] != key[:-1]])]
        own = (key >> np.uint64(52)).astype(np.int64)
        first = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
        at = own[first] + lo
        yield rows[at], number[at], np.concatenate([first, [len(key)]]), key & _HASH


def _cells(h: np.ndarray) -> np.ndarray:
    return (h & np.uint64(_CELLS - 1)).astype(np.int64), ((h >> np.uint64(20)) & np.uint64(_CELLS - 1)).astype(np.int64)


def word_counts(docs: DataFrame) -> np.ndarray:
    """Two rows of cells with how often words occur, summed in two steps over all tasks."""

    def add(total: np.ndarray, held: list[list[np.ndarray]]) -> None:
        for k in range(2):
            if held[k]:
                total[k] += np.bincount(np.concatenate(held[k]), minlength=_CELLS)
                held[k].clear()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        total = np.zeros((2, _CELLS), np.int64)
        for batch in batches:
            data, offsets = text_buffer(batch.column(1))
            held: list[list[np.ndarray]] = [[], []]
            for lo, hi in slices(offsets):
                part = LOWER[data[offsets[lo] : offsets[hi]]]
                words = token_hashes(part, *tokens(part, offsets[lo : hi + 1] - offsets[lo])) >> np.uint64(12)
                for k, cell in enumerate(_cells(words)):
                    held[k].append(cell.astype(np.int32))
                if len(held[0]) == 8:
                    add(total, held)
            add(total, held)
        parts = np.array_split(total.ravel(), _BLOCKS)
        part = TaskContext.get().partitionId() % 512
        yield pa.RecordBatch.from_arrays(
            [pa.array(range(_BLOCKS), pa.int32()), pa.array([part] * _BLOCKS, pa.int32()), pa.array([p.astype(np.uint32).tobytes() for p in parts], pa.binary())],
            names=["block", "part", "cells"],
        )

    rows = summed_blocks(texts(docs).mapInArrow(run, _BLOCK), lambda a, b: np.minimum(a.astype(np.int64) + b, (1 << 32) - 1).astype(np.uint32), np.uint32)
    empty = np.array_split(np.zeros(2 * _CELLS, np.uint32), _BLOCKS)
    return np.concatenate([rows.get(k, empty[k]) for k in range(_BLOCKS)]).reshape(2, _CELLS)


_BUCKETS = 4_096  # of prefix words, whatever the corpus
_PACK = 400_000  # rows packed together
_PACKED = "bucket long, tok binary, doc binary, place binary, lineset binary, wide binary, sign binary"


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of _ROW by bucket of their word, column by column, as they take less on disk so."""
    held: list[pa.RecordBatch] = []
    rows = 0

    def flush() -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held).combine_chunks()
        held.clear()
        bucket = (mix(t.column(0).to_numpy().view(np.uint64) >> np.uint64(12)) % np.uint64(_BUCKETS)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        own = bucket[order]
        cut = np.concatenate([[0], np.flatnonzero(own[1:] != own[:-1]) + 1, [len(own)]])
        cols = [t.column(k).to_numpy()[order] for k in range(4)]
        data, offsets = text_buffer(t.column(4).combine_chunks().take(pa.array(order)))
        cols.append((np.diff(offsets) // 8).astype(np.uint8))
        for lo in range(0, len(cut) - 1, 256):
            spans = list(zip(cut[lo : lo + 256].tolist(), cut[lo + 1 : lo + 257].tolist()))
            packs = [pa.array([planes(c[a:b]) for a, b in spans], pa.binary()) for c in cols]
            signs = pa.array([data[offsets[a] : offsets[b]].tobytes() for a, b in spans], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(own[[a for a, _ in spans]]), *packs, signs], names=[x.split()[0] for x in _PACKED.split(", ")])

    for batch in batches:
        if batch.num_rows:
            held.append(batch)
            rows += batch.num_rows
        if rows >= _PACK:
            yield from flush()
            rows = 0
    if held:
        yield from flush()


def _prefixes(docs: DataFrame, counts: np.ndarray, floor: float, min_words: int, only=None, toks: np.ndarray | None = None, packed: bool = True) -> DataFrame:
    """Rows of _ROW, ``packed`` or not: the prefix words of each line, and settled later copies with length zero. With ``only``, a table of
    lines, those of these lines; with ``toks``, those of these words; then without settled copies."""
    held = docs.sparkSession.sparkContext.broadcast((counts, toks))
    names = ["tok", "doc", "place", "lineset", "sign"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells, words_wanted = held.value
        table = None if only is None else only.value
        for batch in batches:
            ids = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), np.int64)
            if table is not None:
                some = np.flatnonzero(_on(table, ids, np.full(len(ids), -1)))
                batch, ids = batch.take(pa.array(some)), ids[some]
            data, offsets = text_buffer(batch.column(1))
            seen = np.zeros(0, np.uint64)
            order = np.argsort(ids, kind="stable")
            if (order != np.arange(len(order))).any():  # so that the first copy met is the earliest of the batch
                batch = batch.take(pa.array(order))
                ids = ids[order]
                data, offsets = text_buffer(batch.column(1))
            for lo, hi in slices(offsets):
                for rows, number, bounds, words in _line_sets(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]):
                    doc, size = ids[rows + lo], np.diff(bounds)
                    mixed = mix(words)
                    sets = np.add.reduceat(mixed, bounds[:-1])
                    fit = size >= min_words
                    firsts = np.zeros(len(sets), bool)
                    at = np.flatnonzero(fit)
                    _, one = np.unique(sets[at], return_index=True)
                    firsts[at[one]] = True
                    firsts &= ~np.isin(sets, seen)
                    settled = fit & ~firsts
                    seen = np.union1d(seen, sets[firsts])
                    if table is not None:
                        firsts &= _on(table, doc, number)
                    if table is not None or words_wanted is not None:
                        settled[:] = False
                    yield from _emit(doc, number, size, sets, bounds, words, mixed, firsts, settled, cells, floor, names, words_wanted)
        trim()

    whole = texts(docs).filter("doc_id is not null")
    return whole.mapInArrow(lambda batches: _pack(run(batches)), _PACKED) if packed else whole.mapInArrow(run, _ROW)


def _emit(doc, number, size, sets, bounds, words, mixed, firsts, settled, cells, floor, names, wanted=None) -> Iterator[pa.RecordBatch]:
    count = None
    for k, cell in enumerate(_cells(words)):
        got = cells[k][cell]
        count = got if count is None else np.minimum(count, got)
    line = np.repeat(np.arange(len(size)), size)
    level = np.minimum(count, (1 << 20) - 1).astype(np.uint64)
    key = np.sort((line.astype(np.uint64) << np.uint64(52)) | (level << np.uint64(32)) | (words & np.uint64(0xFFFFFFFF)))
    rank = (key >> np.uint64(32)) & np.uint64((1 << 20) - 1)
    pos = np.arange(len(key)) - np.repeat(bounds[:-1], size)
    prefix = size - np.ceil(floor * size - 1e-9).astype(np.int64) + 1
    sent = (pos < prefix[line]) & firsts[line]
    lonely = rank <= 1  # a word of one line only brings no pair
    sent &= ~lonely | (pos == 0)
    wide = sign_words(size)
    ends = np.cumsum(wide)
    flat = np.repeat((ends - wide) * 64, size) + (mixed % np.repeat(wide * 64, size).astype(np.uint64)).astype(np.int64)
    signs = np.packbits((np.bincount(flat, minlength=int(ends[-1]) * 64) & 1).astype(bool), bitorder="little")
    of, tok = line[sent], key[sent] & _HASH
    at, place = np.minimum(pos[sent], 4_095).astype(np.uint64), (number.astype(np.int64) << 32) | size
    # a frequent word is split by length: lines that match are of one class of lengths or of neighbouring ones
    hot = np.flatnonzero(rank[sent] >= HOT)
    if len(hot):
        kind = np.floor(np.log(size[of[hot]]) / -math.log(min(floor, 0.99)) + 1e-9).astype(np.uint64)
        for_next = mix(tok[hot] + mix(kind + np.uint64(2))) & _HASH
        tok[hot] = mix(tok[hot] + mix(kind + np.uint64(1))) & _HASH
        of, at, tok = np.concatenate([of, of[hot]]), np.concatenate([at, at[hot]]), np.concatenate([tok, for_next])
    if wanted is not None:
        keep = wanted[np.minimum(np.searchsorted(wanted, tok), len(wanted) - 1)] == tok if len(wanted) else np.zeros(len(tok), bool)
        of, at, tok = of[keep], at[keep], tok[keep]
    later = np.flatnonzero(settled)
    spread = mix(doc[later].astype(np.uint64) * np.uint64(31) + number[later].astype(np.uint64))
    size_of = np.concatenate([wide[of] * 8, np.zeros(len(later), np.int64)])
    offsets = np.concatenate([[0], np.cumsum(size_of)])
    take = np.repeat((ends[of] - wide[of]) * 8 - offsets[: len(of)], wide[of] * 8) + np.arange(offsets[len(of)])
    cols = [
        pa.array(np.concatenate([((tok << np.uint64(12)) | at).view(np.int64), spread.view(np.int64)])),
        pa.array(np.concatenate([doc[of], doc[later]])),
        pa.array(np.concatenate([place[of], place[later] & ~np.int64(0xFFFFFFFF)])),
        pa.array(np.concatenate([sets[of], sets[later]]).view(np.int64)),
        pa.Array.from_buffers(pa.binary(), len(size_of), [None, pa.py_buffer(offsets.astype(np.int32).tobytes()), pa.py_buffer(signs[take].tobytes())]),
    ]
    yield pa.RecordBatch.from_arrays(cols, names=names)


LEVELS = 5  # signatures of 64 bits, doubled up to four times


def sign_words(size: np.ndarray) -> np.ndarray:
    """64-bit words of the signature of a line of so many words: bits stay above its words, up to 1,024."""
    return 1 << np.clip(np.ceil(np.log2(np.maximum(size, 1) / 48)), 0, LEVELS - 1).astype(np.int64)


class Signs:
    """Signatures of rows, each also folded to every shorter length: folding keeps parity, so two lengths compare."""

    def __init__(self, col: pa.Array):
        _, ends, data = col.buffers()
        offsets = np.frombuffer(ends, np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64) // 8
        raw = np.frombuffer(data, np.uint64) if data is not None and data.size else np.zeros(0, np.uint64)
        words = np.diff(offsets)
        self.level = np.log2(np.maximum(words, 1)).astype(np.int64)
        self.at: list[np.ndarray] = []  # row in the table of its level and below
        self.tables: list[np.ndarray] = []
        fold: dict[int, np.ndarray] = {}
        for k in range(LEVELS - 1, -1, -1):
            own = np.flatnonzero((self.level == k) & (words > 0))
            made = [raw[offsets[own][:, None] + np.arange(1 << k)]]
            rows = [own]
            if k + 1 in fold:
                longer, table = fold[k + 1]
                made.append(table[:, : 1 << k] ^ table[:, 1 << k :])
                rows.append(longer)
            fold[k] = (np.concatenate(rows), np.concatenate(made))
        for k in range(LEVELS):
            place = np.zeros(len(col), np.int64)
            place[fold[k][0]] = np.arange(len(fold[k][0]))
            self.at.append(place)
            self.tables.append(fold[k][1])

    def apart(self, i: np.ndarray, j: np.ndarray, level: int) -> np.ndarray:
        x = self.tables[level][self.at[level][i]] ^ self.tables[level][self.at[level][j]]
        return np.bitwise_count(x).sum(1, dtype=np.int64)


def _overlap(a: np.ndarray, b: np.ndarray, floor: float) -> np.ndarray:
    """The least number of shared words with which sets of these sizes are similar enough."""
    return np.ceil(floor / (1 + floor) * (a + b) - 1e-9)


def _near(n: np.ndarray, pos: np.ndarray, sign: Signs, rows: np.ndarray, i: np.ndarray, j: np.ndarray, floor: float) -> tuple[np.ndarray, np.ndarray]:
    """Which pairs pass the length, position and signature filters (indices), and how far their signatures are apart in
    parts of what a pair may differ by. ``rows``: where each row's signature is."""
    a, b = n[i], n[j]
    need = _overlap(a, b, floor)
    ok = np.flatnonzero((np.minimum(a, b) >= np.ceil(floor * np.maximum(a, b) - 1e-9)) & (np.minimum(a - pos[i], b - pos[j]) >= need))
    may = (a + b - 2 * need)[ok].astype(np.int64)
    gap = np.zeros(len(ok))
    level = np.minimum(sign.level[rows[i[ok]]], sign.level[rows[j[ok]]]) if len(ok) else np.zeros(0, np.int64)
    for k in range(LEVELS):
        at = np.flatnonzero(level >= k) if k == 0 else np.flatnonzero(level == k)
        if len(at):
            far = sign.apart(rows[i[ok[at]]], rows[j[ok[at]]], k)
            gap[at] = far / np.maximum(may[at], 1)
            keep = np.ones(len(ok), bool)
            keep[at[far > may[at]]] = False
            if not keep.all():
                ok, may, gap, level = ok[keep], may[keep], gap[keep], level[keep]
    return ok, gap


def _short_runs(run: np.ndarray, n: np.ndarray, pos: np.ndarray, sign: Signs, rows: np.ndarray, floor: float) -> tuple:
    """Pairs inside runs, sorted by length, that pass the filters: all runs are walked at once, offset by offset."""
    live, d, left, right, gap = np.arange(len(run)), 0, [], [], []
    while len(live):
        d += 1
        live = live[live + d < len(run)]
        j = live + d
        go = (run[live] == run[j]) & (n[live] >= np.ceil(floor * n[j] - 1e-9))
        live, j = live[go], j[go]
        ok, far = _near(n, pos, sign, rows, live, j, floor)
        left.append(live[ok])
        right.append(j[ok])
        gap.append(far)
    return np.concatenate(left), np.concatenate(right), np.concatenate(gap)


def _long_run(n: np.ndarray, pos: np.ndarray, sign: Signs, rows: np.ndarray, floor: float, only: np.ndarray | None) -> tuple:
    """As above for one long run, sorted by order in the corpus: each line in turn is the earlier one. A line with SURE
    near partners, or ENOUGH of any kind, is looked at no more; the last result names such lines. With ``only``,
    these lines alone are later ones, and they are given all their partners."""
    found, near_found = np.zeros(len(n), np.int64), np.zeros(len(n), np.int64)
    active = np.arange(1, len(n)) if only is None else np.flatnonzero(only)
    left, right, gap, closed = [], [], [], np.zeros(len(n), bool)
    for i in range(len(n) - 1):
        active = active[np.searchsorted(active, i, "right") :]
        if not len(active):
            break
        ok, far = _near(n, pos, sign, rows, np.full(len(active), i), active, floor)
        hit = active[ok]
        left.append(np.full(len(hit), i))
        right.append(hit)
        gap.append(far)
        if len(hit) and only is None:
            found[hit] += 1
            near_found[hit[far <= NEAR]] += 1
            done = hit[(near_found[hit] >= SURE) | (found[hit] >= ENOUGH)]
            if len(done):
                closed[done] = True
                active = active[~closed[active]]
    if not left:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0), closed
    return np.concatenate(left), np.concatenate(right), np.concatenate(gap), closed


NEAR = 0.5  # of what a pair may differ by
FEW = 2_000_000  # words that are sent out at most
LONG = 1_024  # rows of a long run
SURE, ENOUGH = 6, 48  # near partners, and partners of any kind, after which a line of a long run rests


def _meet(rows: DataFrame, floor: float, only: DataFrame | None = None, flush: int = 60_000) -> DataFrame:
    """(doc, line, e_doc, e_line, rest, more): e_* an earlier partner to verify; settled copies have none.

    ``rest`` holds the further partners of a line as packed pairs of numbers; ``more`` tells that even these aren't all.
    With ``only(doc, line)``, all partners of these lines are rows."""
    table = None if only is None else _bit_table(only)

    def pairs(c: dict[str, np.ndarray], signs: pa.Array) -> pd.DataFrame:
        line, n = c["place"] >> 32, c["place"] & 0xFFFFFFFF
        done = n == 0
        order = np.lexsort((line, c["doc"], c["lineset"], n, c["tok"] >> 12))
        order = order[~done[order]]
        out = [(c["doc"][done], line[done], None, None, None, None)]
        tok, doc, sets = c["tok"][order], c["doc"][order], c["lineset"][order]
        line, n, pos, tok = line[order], n[order], tok & 4_095, tok >> 12
        copy = np.zeros(len(tok), bool)  # later copies follow the first
        copy[1:] = (tok[1:] == tok[:-1]) & (sets[1:] == sets[:-1]) & (n[1:] == n[:-1])
        told = copy & (pos == 0)
        out.append((doc[told], line[told], None, None, None, None))
        tok, doc, line, n, pos, rows = (x[~copy] for x in (tok, doc, line, n, pos, order))
        sign = Signs(signs)
        bounds = np.concatenate([[0], np.flatnonzero(tok[1:] != tok[:-1]) + 1, [len(tok)]]) if len(tok) else np.zeros(1, np.int64)
        size = np.diff(bounds)
        run = np.repeat(np.arange(len(size)), size)
        short = np.flatnonzero(size[run] < LONG) if len(size) else np.zeros(0, np.int64)
        early, late, gap, shut = [], [], [], np.zeros(len(tok), bool)
        wanted = None if table is None else _on(table.value, doc, line)
        if len(short):
            i, j, far = _short_runs(run[short], n[short], pos[short], sign, rows[short], floor)
            i, j = short[i], short[j]
            swap = (doc[i] > doc[j]) | ((doc[i] == doc[j]) & (line[i] > line[j]))
            early.append(np.where(swap, j, i))
            late.append(np.where(swap, i, j))
            gap.append(far)
        for r in np.flatnonzero(size >= LONG):
            at = np.arange(bounds[r], bounds[r + 1])
            at = at[np.lexsort((line[at], doc[at]))]
            i, j, far, closed = _long_run(n[at], pos[at], sign, rows[at], floor, None if wanted is None else wanted[at])
            early.append(at[i])
            late.append(at[j])
            gap.append(far)
            shut[at[closed]] = True
        if early and sum(map(len, early)):
            early, late, gap = np.concatenate(early), np.concatenate(late), np.concatenate(gap)
            order = np.lexsort((gap, late))
            early, late, gap = early[order], late[order], gap[order]
            head = np.flatnonzero(np.concatenate([[True], late[1:] != late[:-1]]))
            size = np.diff(np.concatenate([head, [len(late)]]))
            nth = np.arange(len(late)) - np.repeat(head, size)
            keep = nth < np.where(np.repeat(gap[head], size) <= NEAR, 1, 3)
            rest = np.full(len(late), None, object)
            if wanted is not None:
                keep = wanted[late]
            else:
                both = np.stack([doc[early], line[early]], 1).astype(np.int64)
                for h, m in zip(head[size > 1].tolist(), size[size > 1].tolist()):
                    kept = 1 if gap[h] <= NEAR else 3
                    if m > kept:
                        rest[h] = both[h + kept : h + m].tobytes()
            out.append((doc[late[keep]], line[late[keep]], doc[early[keep]], line[early[keep]], rest[keep], shut[late[keep]]))
        frames = []
        for d, k, e_doc, e_line, rest, more in out:
            if len(d):
                none = [pd.NA] * len(d) if e_doc is None else None
                frames.append(pd.DataFrame({
                    "doc": d, "line": k.astype(np.int32),
                    "e_doc": pd.array(none or e_doc, dtype="Int64"), "e_line": pd.array(none or e_line.astype(np.int32), dtype="Int32"),
                    "rest": None if rest is None else rest, "more": False if more is None else more,
                }))
        return pd.concat(frames, ignore_index=True) if frames else pd.DataFrame({k: [] for k in schema.names})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        now, rows_held = None, 0
        for batch in batches:
            for bucket, *pack in zip(*(batch.column(i).to_pylist() for i in range(7))):
                if bucket != now and rows_held >= flush:
                    yield from told(held)
                    held, rows_held = [], 0
                now = bucket
                held.append(pack)
                rows_held += len(pack[0]) // 8
        if held:
            yield from told(held)
        trim()

    def told(packs: list[tuple]) -> Iterator[pa.RecordBatch]:
        """Whole buckets, a few words after the other where a bucket is large."""
        cols = [np.concatenate([from_planes(p[k], np.int64) for p in packs]) for k in range(4)]
        wide = np.concatenate([np.frombuffer(p[4], np.uint8) for p in packs]).astype(np.int64)
        offsets = np.concatenate([[0], np.cumsum(wide * 8)])
        signs = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(wide), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(b"".join(p[5] for p in packs))])
        order = np.argsort(cols[0] >> 12, kind="stable")
        tok = cols[0][order] >> 12
        ends = np.append(np.flatnonzero(tok[1:] != tok[:-1]) + 1, len(tok))
        lo = 0
        while lo < len(tok):
            hi = int(ends[np.searchsorted(ends, min(lo + flush, len(tok)))])
            some = order[lo:hi]
            c = {x.split()[0]: col[some] for x, col in zip(_ROW.split(", "), cols)}
            yield pa.RecordBatch.from_pandas(pairs(c, signs.take(pa.array(some)).cast(pa.binary())), schema=schema, preserve_index=False)
            lo = hi

    schema = pa.schema([("doc", pa.int64()), ("line", pa.int32()), ("e_doc", pa.int64()), ("e_line", pa.int32()), ("rest", pa.binary()), ("more", pa.bool_())])
    dealt = rows.repartition("bucket").sortWithinPartitions("bucket")
    return dealt.mapInArrow(run, "doc long, line int, e_doc long, e_line int, rest binary, more boolean")


_BITS = (1 << 20, 1 << 29)  # of the table of wanted lines: least and most (64 MB)


def _bit(doc: np.ndarray, line: np.ndarray, bits: int) -> np.ndarray:
    return (mix(mix(doc.astype(np.int64).view(np.uint64)) + line.astype(np.int64).view(np.uint64)) & np.uint64(bits - 1)).astype(np.int64)


def _on(table: np.ndarray, doc: np.ndarray, line: np.ndarray) -> np.ndarray:
    bit = _bit(doc, line, len(table) * 8)
    return ((table[bit >> 3] >> (bit & 7).astype(np.uint8)) & 1).astype(bool)


def _bit_table(wanted: DataFrame):
    """A hash table of bits of the ``wanted(doc, line)`` lines and, as line -1, of their documents; sent out.

    Its size follows from their number, sixteen bits each up to a bound; a bit that two lines share only means a line looked
    at in vain, so beyond the bound the table filters less and the result is the same."""
    bits = min(max(1 << (16 * wanted.count()).bit_length(), _BITS[0]), _BITS[1])

    def mark(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        table = np.zeros(bits // 8, np.uint8)
        for pdf in batches:
            doc, line = pdf["doc"].to_numpy(), pdf["line"].to_numpy().astype(np.int64)
            for at in (_bit(doc, line, bits), _bit(doc, np.full(len(doc), -1), bits)):
                np.bitwise_or.at(table, at >> 3, np.uint8(1) << (at & 7).astype(np.uint8))
        parts = np.array_split(table, _BLOCKS)
        yield pd.DataFrame({"block": range(_BLOCKS), "part": TaskContext.get().partitionId() % 512, "cells": [p.tobytes() for p in parts]})

    rows = summed_blocks(wanted.mapInPandas(mark, _BLOCK), np.bitwise_or, np.uint8)
    empty = np.array_split(np.zeros(bits // 8, np.uint8), _BLOCKS)
    return wanted.sparkSession.sparkContext.broadcast(np.concatenate([rows.get(k, empty[k]) for k in range(_BLOCKS)]))


def _wanted_words(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(doc, line, words): word sets of the ``wanted(doc, line)`` lines and perhaps of a few others; only their documents
    are looked into."""
    held = _bit_table(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = held.value
        for batch in batches:
            ids = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), np.int64)
            some = np.flatnonzero(_on(table, ids, np.full(len(ids), -1)))
            if not len(some):
                continue
            batch, ids = batch.take(pa.array(some)), ids[some]
            data, offsets = text_buffer(batch.column(1))
            for lo, hi in slices(offsets):
                for rows, number, bounds, words in _line_sets(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]):
                    doc = ids[rows + lo]
                    pick = np.flatnonzero(_on(table, doc, number))
                    if len(pick):
                        size = np.diff(bounds)[pick]
                        cut = np.concatenate([[0], np.cumsum(size)])
                        flat = words[np.repeat(bounds[pick] - cut[:-1], size) + np.arange(cut[-1])].view(np.int64)
                        cols = [pa.array(doc[pick]), pa.array(number[pick].astype(np.int32)), pa.ListArray.from_arrays(pa.array(cut.astype(np.int32)), pa.array(flat))]
                        yield pa.RecordBatch.from_arrays(cols, names=["doc", "line", "words"])

    return texts(docs).filter("doc_id is not null").mapInArrow(run, "doc long, line int, words array<long>")


def _verified(docs: DataFrame, cand: DataFrame, floor: float) -> DataFrame:
    """The lines (doc, line) of ``cand`` of which a partner is true."""
    wanted = cand.select("doc", "line").unionByName(cand.select(F.col("e_doc").alias("doc"), F.col("e_line").alias("line")))
    words = staged(_wanted_words(docs, staged(wanted.distinct(), "wanted-lines")), "line-words")
    early = words.select(F.col("doc").alias("e_doc"), F.col("line").alias("e_line"), F.col("words").alias("e_words"))
    # by merging at every size: a file's bytes say little about arrays of words, so none is sent out by its estimate
    both = cand.join(words.hint("merge"), ["doc", "line"]).join(early.hint("merge"), ["e_doc", "e_line"])
    shared = F.size(F.array_intersect("words", "e_words"))
    true = shared >= floor * (F.size("words") + F.size("e_words") - shared) - 1e-9
    return both.filter(true).select("doc", "line").distinct()


def later_matches(docs: DataFrame, similarity: float = 0.8, min_words: int = 1) -> DataFrame:
    """(doc_id, line): lines that have an earlier line, by (doc_id, line), of at least this Jaccard similarity of word sets.

    Lines are parted by line feeds and numbered from 0; words are parted by ASCII white space, A-Z lower-cased. Lines without
    words are left alone, and so are those of fewer than ``min_words`` different words where that is more than one. Null texts are empty; rows with a
    null doc_id take no part; rows that repeat a doc_id are told apart by nothing, so their equal lines count as copies
    and what goes from one goes from each. An empty table gives an empty result.
    """
    counts = word_counts(docs)
    rows = _prefixes(docs, counts, similarity, min_words)
    # what is read more than once is a table in the shared folder: a lost executor costs nothing of it
    found = staged(_meet(rows, similarity), "line-pairs")
    copies = found.filter("e_doc is null").select("doc", "line")
    near = found.filter("e_doc is not null")
    true = staged(_verified(docs, staged(near.select("doc", "line", "e_doc", "e_line").distinct(), "line-candidates"), similarity), "line-matches")
    # lines with no true partner yet: first what else was found, then, if that wasn't all, everything
    open_ = staged(near.filter("rest is not null or more").select("doc", "line", "rest", "more").join(true, ["doc", "line"], "left_anti"), "open-lines")
    if not open_.isEmpty():
        further = open_.filter("rest is not null").select("doc", "line", "rest").mapInPandas(_unpacked, _PAIR).distinct()
        rest = staged(_verified(docs, staged(further, "further-candidates"), similarity), "further-matches")
        true = true.unionByName(rest)
        last = staged(open_.filter("more").select("doc", "line").distinct().join(rest, ["doc", "line"], "left_anti"), "last-lines")
        if not last.isEmpty():
            # of the lines' words, if they are few, only the rows are dealt again
            word = F.call_function("shiftright", F.col("tok"), F.lit(12)).bitwiseAND((1 << 52) - 1)
            used = staged(_prefixes(docs, counts, similarity, min_words, only=_bit_table(last), packed=False).select(word.alias("w")).distinct(), "last-words")
            if used.count() <= FEW:
                toks = np.sort(used.toPandas()["w"].to_numpy().astype(np.uint64))  # at most FEW numbers
                rows = _prefixes(docs, counts, similarity, min_words, toks=toks)
            every = _meet(rows, similarity, last).filter("e_doc is not null").select("doc", "line", "e_doc", "e_line")
            true = true.unionByName(_verified(docs, staged(every.distinct(), "all-candidates"), similarity))
    return copies.unionByName(true).distinct().select(F.col("doc").alias("doc_id"), "line")


_PAIR = "doc long, line int, e_doc long, e_line int"


def _unpacked(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        parts = [np.frombuffer(x, np.int64).reshape(-1, 2) for x in pdf["rest"]]
        size = [len(p) for p in parts]
        both = np.concatenate([np.zeros((0, 2), np.int64), *parts])
        yield pd.DataFrame({"doc": np.repeat(pdf["doc"].to_numpy(), size), "line": np.repeat(pdf["line"].to_numpy(), size), "e_doc": both[:, 0], "e_line": both[:, 1].astype(np.int32)})


def removed_by_document(docs: DataFrame, **how) -> DataFrame:
    """(doc_id, n_lines, removed): for each document its number of lines and the numbers of those that go."""
    gone = later_matches(docs, **how).groupBy("doc_id").agg(F.sort_array(F.collect_set("line")).alias("removed"))
    feeds = F.octet_length("text") - F.octet_length(F.replace("text", F.lit("\n"), F.lit("")))
    base = texts(docs).select("doc_id", (feeds + 1).cast("long").alias("n_lines"))
    return base.join(gone, "doc_id", "left").select("doc_id", "n_lines", F.coalesce("removed", F.array().cast("array<int>")).alias("removed"))


def without_later_lines(docs: DataFrame, **how) -> DataFrame:
    """The documents, all columns, without the lines that go; a text of which all lines go is empty.

    Null texts stay null, empty ones empty, and rows with a null doc_id stay whole. Rows that repeat a doc_id each lose the
    lines that go from that id. An empty table gives an empty one. Other columns stay as they are, whatever their names.
    """
    gone = later_matches(docs, **how).groupBy(F.col("doc_id").alias("_k")).agg(F.collect_set("line").alias("_l"))
    row = docs.select(F.col("doc_id").cast("long").alias("_k"), F.struct("*").alias("_d"))
    text = F.col("_d.text")
    kept = F.array_join(F.filter(F.split(text, "\n"), lambda _, i: ~F.array_contains("_l", i)), "\n")
    new = F.when(F.col("_l").isNull(), text).otherwise(kept)
    return row.join(gone, "_k", "left").select(*[(new if c == "text" else F.col("_d").getField(c)).alias(c) for c in docs.columns])
