"""SimHash near-duplicates with a covering family of bit masks: no pair within the radius is missed.

Every fingerprint bit gets a vector of radius+1 bits. For each of the 2**(radius+1) - 1 non-zero vectors v, a mask keeps
the bits whose vector has an odd product with v. The vectors of at most ``radius`` differing bits never span the whole
space, so some v is orthogonal to all of them: its mask drops those bits and the pair falls into one bucket.
"""

from __future__ import annotations

import functools
import random
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, mix, slices, staged, text_buffer, texts, token_hashes, tokens, trim
from .components import components


@functools.cache
def covering_masks(radius: int, bits: int = 64, seed: int = 7, tries: int = 60) -> list[int]:
    """One mask for each non-zero vector v of radius+1 bits: the positions whose own vector has odd product with v.

    Positions that differ lie outside the mask of some v, because at most ``radius`` vectors leave a v orthogonal to all
    of them. The vectors are dealt over all non-zero values, each as often as any other or once less; of some ways to deal
    them the one whose least mask keeps most bits is taken, so that no bucket holds more than it must.
    """
    size, rnd, best = (1 << (radius + 1)) - 1, random.Random(seed), []
    for _ in range(tries):
        own = list(range(1, size + 1)) * (bits // size) + rnd.sample(range(1, size + 1), bits % size)
        rnd.shuffle(own)
        masks = [sum(1 << i for i, x in enumerate(own) if (x & v).bit_count() & 1) for v in range(1, size + 1)]
        if not best or min(m.bit_count() for m in masks) > min(m.bit_count() for m in best):
            best = masks
    return best


def fingerprints(docs: DataFrame, words: int = 4, seed: int = 42) -> DataFrame:
    """(doc_id, fp long): 64-bit majority of the XXH64 of all word shingles, repeats included.

    A text with fewer words than a shingle has its whole word sequence as the only shingle; a text without words, empty
    or null, has fingerprint zero. Text is read whole, whatever its length.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        digest = xxhash.xxh64_intdigest
        for batch in batches:
            data, offsets = text_buffer(batch.column(1))
            out = np.zeros(batch.num_rows, np.uint64)
            for lo, hi in slices(offsets, 1 << 20):
                part = LOWER[data[offsets[lo] : offsets[hi]]]
                for row in range(lo, hi):
                    toks = part[offsets[row] - offsets[lo] : offsets[row + 1] - offsets[lo]].tobytes().split()
                    if not toks:
                        continue
                    joined = b" ".join(toks)
                    ends = np.cumsum(np.fromiter(map(len, toks), np.int64, len(toks)) + 1)
                    starts = ends - np.fromiter(map(len, toks), np.int64, len(toks)) - 1
                    k = min(words, len(toks))
                    a, b = starts[: len(toks) - k + 1].tolist(), (ends[k - 1 :] - 1).tolist()
                    h = np.fromiter((digest(joined[s:e], seed) for s, e in zip(a, b)), np.uint64, len(a))
                    out[row] = majority(h)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out.view(np.int64))], names=["doc_id", "fp"])
        trim()

    return texts(docs).mapInArrow(run, "doc_id long, fp long")


def majority(h: np.ndarray) -> int:
    """The bits that are set in over half of ``h``."""
    total = np.zeros(64, np.int64)
    for lo in range(0, len(h), 1 << 15):
        part = h[lo : lo + (1 << 15)]
        total += np.unpackbits(part.view(np.uint8).reshape(len(part), 8), axis=1, bitorder="little").sum(0, dtype=np.int32)
    return int(np.packbits(total * 2 > len(h), bitorder="little").view(np.uint64)[0])


def bucket_links(ids: np.ndarray, fps: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Links that join what lies within ``radius``, at most one for each fingerprint: a breadth-first walk.

    Each step compares one fingerprint with those not yet reached, so a dense group costs little more than its size.
    """
    left = np.arange(len(ids))
    out: list[tuple[int, int]] = []
    while len(left):
        todo, left = [left[0]], left[1:]
        while todo and len(left):
            x = todo.pop()
            near = np.bitwise_count(fps[left] ^ fps[x]) <= radius
            if near.any():
                found = left[near]
                out.extend((int(ids[x]), int(ids[y])) for y in found)
                todo.extend(found)
                left = left[~near]
    return out


def links(distinct: DataFrame, radius: int = 4, block: int = 20_000) -> DataFrame:
    """(a, b): links among distinct fingerprints ``distinct(node, fp)`` that connect all pairs within ``radius``.

    All pairs within the radius meet in the bucket of some mask. A bucket above ``block`` fingerprints is only named in
    the first pass; it is then dealt into blocks, and every two blocks meet in a task of their own. So no task holds
    more than two blocks and no pair is lost.
    """
    signed = [m - (1 << 64) if m >> 63 else m for m in covering_masks(radius)]
    # the mask's number above forty bits of a hash: buckets that share these are one, and distances are looked at anyway
    parts = F.array(*[F.xxhash64(F.col("fp").bitwiseAND(F.lit(m))).bitwiseAND(F.lit((1 << 40) - 1)) + F.lit(i << 40) for i, m in enumerate(signed)])
    keyed = distinct.select(F.explode(parts).alias("key"), "node", "fp")
    met = _meet(keyed.withColumn("deal", F.lit(0)), radius, block)
    first = staged(met, "links")
    big = first.filter("key is not null").groupBy("key").agg(F.max("n").alias("n"))
    out = first.filter("key is null").select("a", "b")
    if big.isEmpty():
        return out
    big = staged(keyed.join(big.select("key"), "key").groupBy("key").agg(F.count(F.lit(1)).alias("n")), "big")
    blocks = F.ceil(F.col("n") / F.lit(block)).cast("int")
    many = (
        keyed.join(big, "key")
        .withColumn("own", F.pmod(F.xxhash64("node"), blocks).cast("int"))
        .withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
        .withColumn("deal", F.least("own", "other") * 100_000 + F.greatest("own", "other"))
    )
    return out.unionByName(_meet(many, radius, None).select("a", "b")).distinct()


def _meet(keyed: DataFrame, radius: int, block: int | None) -> DataFrame:
    """Links inside each bucket (key, deal); a bucket of more than ``block`` rows gives its key and size so far instead."""

    def flush(frames: list[pd.DataFrame], out: list[tuple]) -> None:
        pdf = frames[0] if len(frames) == 1 else pd.concat(frames, ignore_index=True)
        ids, fps = pdf["node"].to_numpy(), pdf["fp"].to_numpy().view(np.uint64)
        key, deal = pdf["key"].to_numpy(), pdf["deal"].to_numpy()
        cuts = np.flatnonzero((key[1:] != key[:-1]) | (deal[1:] != deal[:-1])) + 1
        bounds = np.concatenate([[0], cuts, [len(key)]])
        for k in np.flatnonzero(np.diff(bounds) > 1):
            lo, hi = bounds[k], bounds[k + 1]
            if block and hi - lo > block:
                out.append((None, None, int(key[lo]), int(hi - lo)))
            else:
                out.extend((a, b, None, None) for a, b in bucket_links(ids[lo:hi], fps[lo:hi], radius))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        rows = 0
        for pdf in batches:
            if not len(pdf):
                continue
            key, deal = pdf["key"].to_numpy(), pdf["deal"].to_numpy()
            change = np.flatnonzero((key != key[-1]) | (deal != deal[-1]))
            cut = int(change[-1]) + 1 if len(change) else 0  # the last bucket may go on in the next batch
            if held and cut == 0 and (held[-1]["key"].iat[-1], held[-1]["deal"].iat[-1]) == (key[0], deal[0]):
                if not block or rows <= block:  # beyond the block, rows of a bucket that is only named aren't kept
                    held.append(pdf)
                    rows += len(pdf)
                continue
            out: list[tuple] = []
            if cut:
                flush([*held, pdf.iloc[:cut]], out)
                held, rows = [pdf.iloc[cut:]], len(pdf) - cut
            else:
                if held:
                    flush(held, out)
                held, rows = [pdf], len(pdf)
            yield pd.DataFrame(out, columns=["a", "b", "key", "n"]).astype("Int64")
        out = []
        if held:
            flush(held, out)
        yield pd.DataFrame(out, columns=["a", "b", "key", "n"]).astype("Int64")

    return (
        keyed.select("key", "deal", "node", "fp")
        .repartition("key", "deal")
        .sortWithinPartitions("key", "deal", "node")
        .mapInPandas(run, "a long, b long, key long, n long")
    )


def near_duplicates(docs: DataFrame, words: int = 4, radius: int = 4, seed: int = 42, block: int = 20_000) -> DataFrame:
    """(doc_id, fp, component_id) for each document: the smallest doc_id it reaches over links of at most ``radius`` bits.

    Equal fingerprints are collapsed before any bucket is formed, so a group of copies is one node. Null or empty texts
    share fingerprint zero and link like any other. Rows with a null doc_id keep a null component and link nothing.
    Repeated doc_ids give repeated rows. An empty table gives an empty table.
    """
    fps = staged(fingerprints(docs, words, seed), "fingerprints")
    distinct = fps.filter("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("node"))
    distinct = staged(distinct, "distinct")
    comp = components(links(distinct, radius, block))
    root = distinct.join(comp, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return fps.join(root, "fp", "left").select(
        "doc_id", "fp", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id")
    )


# --- copies by similarity -----------------------------------------------------------------------------------------


def word_sets(docs: DataFrame) -> DataFrame:
    """(doc_id, copy, fp): a digest of the word sequence, equal for copies, and the fingerprint of the set of words.

    Near copies share nearly all words even where many of their shingles differ, so this fingerprint of theirs differs in
    few bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_buffer(batch.column(1))
            out, copy = np.zeros(batch.num_rows, np.uint64), [""] * batch.num_rows
            for lo, hi in slices(offsets, 1 << 20):
                part, bounds = LOWER[data[offsets[lo] : offsets[hi]]], offsets[lo : hi + 1] - offsets[lo]
                starts, ends = tokens(part, bounds)
                h = token_hashes(part, starts, ends)
                cut = np.searchsorted(starts, bounds)
                for row in range(lo, hi):
                    own = h[cut[row - lo] : cut[row - lo + 1]]
                    copy[row] = xxhash.xxh128_hexdigest(own.tobytes())
                    out[row] = majority(np.unique(own)) if len(own) else 0
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(copy), pa.array(out.view(np.int64))], names=["doc_id", "copy", "fp"])
        trim()

    return texts(docs).filter("doc_id is not null").mapInArrow(run, "doc_id long, copy string, fp long")


def shingle_sets(docs: DataFrame, words: int) -> DataFrame:
    """(doc_id, shingles): sorted hashes of the different runs of words; of the whole sequence if that is shorter."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_buffer(batch.column(1))
            for lo, hi in slices(offsets, 1 << 20):
                part, bounds = LOWER[data[offsets[lo] : offsets[hi]]], offsets[lo : hi + 1] - offsets[lo]
                starts, ends = tokens(part, bounds)
                h = token_hashes(part, starts, ends)
                cut = np.searchsorted(starts, bounds)
                made = []
                for row in range(lo, hi):
                    own = h[cut[row - lo] : cut[row - lo + 1]]
                    k = min(words, len(own))
                    run_ = np.zeros(len(own) - k + 1 if k else 0, np.uint64)
                    for j in range(k):
                        run_ = mix(run_ + own[j : j + len(run_)])
                    made.append(np.unique(run_).view(np.int64))
                ends_ = np.concatenate([[0], np.cumsum([len(m) for m in made])]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.ListArray.from_arrays(pa.array(ends_), pa.array(np.concatenate(made)))], names=["doc_id", "shingles"])
        trim()

    return texts(docs).mapInArrow(run, "doc_id long, shingles array<long>")


def _settled(pdf: pd.DataFrame, similarity: float) -> pd.DataFrame:
    """(node, leader) of what goes in one group."""
    lead: list[tuple[int, set]] = []
    out = []
    for node, shingles in sorted(zip(pdf["node"], map(set, pdf["shingles"])), key=lambda x: x[0]):
        for leader, own in lead:
            shared = len(own & shingles)
            if shared >= similarity * (len(own) + len(shingles) - shared) - 1e-9:
                out.append((node, leader))
                break
        else:
            lead.append((node, shingles))
    return pd.DataFrame(out, columns=["node", "leader"])


def copies(docs: DataFrame, words: int = 5, similarity: float = 0.8, radius: int = 7, block: int = 20_000, share: int = 5_000, few: int = 1_000_000) -> DataFrame:
    """(doc_id, kept_id): documents that go, each with the one that stays for it.

    Texts of one word sequence are one node. Nodes whose word sets' fingerprints differ in at most ``radius`` bits, all of
    which meet under the covering masks, may be near copies; chains of them make groups. In a group the smallest id stays,
    what has at least ``similarity`` by Jaccard of ``words``-word shingles with it goes, and of the rest the smallest stays
    in turn, until nothing is left; so what goes is similar enough to what stays for it. A large group meets its leader in
    shares of ``share`` nodes; once no more than ``few`` shingles are left in all, each group is settled in one go.
    """
    sets = staged(word_sets(docs), "word-sets")
    nodes = staged(sets.groupBy("copy").agg(F.min("doc_id").alias("node"), F.first("fp").alias("fp")), "nodes")
    group = components(links(nodes.select("node", "fp"), radius, block))
    group = staged(group.select(F.col("component").alias("group"), "node"), "groups")
    text = texts(docs).filter("doc_id is not null").join(group.select(F.col("node").alias("doc_id")), "doc_id", "left_semi")
    # rows that repeat an id are one document here, with all their shingles
    found = shingle_sets(text, words).groupBy(F.col("doc_id").alias("node")).agg(F.array_distinct(F.flatten(F.collect_list("shingles"))).alias("shingles"))
    left = staged(group.join(found, "node"), "members")
    gone = None
    while True:
        lead = left.groupBy("group").agg(F.min("node").alias("leader"), F.ceil(F.count(F.lit(1)) / share).cast("int").alias("parts"))
        lead = staged(lead.filter("parts > 0"), "leaders")
        own = lead.join(left.select(F.col("node").alias("leader"), F.col("shingles").alias("own")), "leader").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
        rest = left.join(lead, "group").filter("node != leader").withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")).drop("leader", "parts")
        met = rest.join(own, ["group", "part"])
        shared = F.size(F.array_intersect("shingles", "own"))
        met = staged(met.withColumn("alike", shared >= similarity * (F.size("shingles") + F.size("own") - shared) - 1e-9).select("group", "node", "leader", "shingles", "alike"), "met")
        out = met.filter("alike").select("node", "leader")
        gone = out if gone is None else gone.unionByName(out)
        left = met.filter("NOT alike").select("group", "node", "shingles")
        size = left.agg(F.sum(F.size("shingles"))).first()[0]
        if size is None:
            break
        if size <= few:  # what is left fits one task: its groups are settled there, in the same way
            gone = gone.unionByName(left.groupBy("group").applyInPandas(functools.partial(_settled, similarity=similarity), "node long, leader long"))
            break
    near = nodes.join(staged(gone, "gone"), "node").select("copy", F.col("leader").alias("kept_id"))
    same = sets.join(nodes.select("copy", "node"), "copy").join(near, "copy", "left").select("doc_id", F.coalesce("kept_id", "node").alias("kept_id"))
    return same.filter("doc_id != kept_id").groupBy("doc_id").agg(F.min("kept_id").alias("kept_id"))


def keep_one(docs: DataFrame, **how) -> DataFrame:
    """The documents, all columns, without near copies (see ``copies``): of each group the smallest doc_id stays.

    Rows with a null doc_id stay. Null and empty texts are copies of each other. Rows that repeat a doc_id are one document:
    all stay or all go. An empty table gives an empty one; columns of any other names stay as they are.
    """
    gone = copies(docs, **how).select(F.col("doc_id").alias("_k"))
    row = docs.select(F.col("doc_id").cast("long").alias("_k"), F.struct("*").alias("_d"))
    return row.join(gone, "_k", "left_anti").select(*[F.col("_d").getField(c).alias(c) for c in docs.columns])
