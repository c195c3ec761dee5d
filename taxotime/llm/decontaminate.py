"""Benchmark decontamination: size-partitioned MinHash containment search, verified exactly. DataFrame functions only.

A document's shingles that no test item has can't change how much of an item it contains, so they are dropped while the
text streams past the (checked) broadcast table of item shingles. What is left of a document is as short as what it
took from the benchmark, which makes containment and Jaccard similarity close and MinHash sharp. Documents with the same
remainder are one set. Sets are partitioned by size; from item size and the partition's upper size follows the Jaccard
similarity that the wanted containment implies, and from it how many minima make a band, so that a miss has a
probability below ``miss``. Where even one minimum a band can't give that (a remainder far larger than the item), the
key is each shingle itself, which misses nothing.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import staged

_SPACE = " \t\n\x0b\x0c\r"


def words_of(text: Column) -> Column:
    """Lower-cased words, parted by ASCII white space; null gives none."""
    clean = F.btrim(F.lower(F.coalesce(text, F.lit(""))), F.lit(_SPACE))
    return F.when(F.length(clean) == 0, F.array().cast("array<string>")).otherwise(F.split(clean, r"[ \t\n\x0B\f\r]+"))


def shingle_hashes(words: Column, k: int) -> Column:
    """A hash of each run of k words; of all words if there are fewer; none without words."""
    n = F.size(words)
    at = F.sequence(F.lit(1), F.greatest(n - (k - 1), F.lit(1)))
    return F.when(n == 0, F.array().cast("array<bigint>")).otherwise(F.transform(at, lambda i: F.xxhash64(F.slice(words, i, k))))


def rows_per_band(share: Column, minima: int, miss: float, choices: tuple[int, ...] = (1, 2, 4)) -> Column:
    """The largest band size with which a pair of Jaccard similarity ``share`` is missed at most so often; else 0."""
    out = F.lit(0)
    for r in choices:
        least = (1 - miss ** (r / minima)) ** (1 / r)
        out = F.when(share >= least, F.lit(r)).otherwise(out)
    return out


def leaks(
    docs: DataFrame, items: DataFrame, words: int = 5, containment: float = 0.8, minima: int = 128, miss: float = 1e-9,
    broadcast_rows: int = 2_000_000,
) -> DataFrame:
    """(doc_id, item_id, n_shared, n_item, containment): items of which a document holds the wanted share of shingles.

    Null, empty and blank texts, of documents or items, match nothing. A text with fewer words than a shingle has its
    word sequence as only shingle, so such an item is found in documents that consist of it. Rows with null ids are
    ignored. Repeated doc_ids or item_ids count as one text with all their shingles. An empty table on either side gives
    an empty result. Other columns are left behind. The item shingles are broadcast if they are at most
    ``broadcast_rows``; else they are joined by a shuffle.
    """
    wanted = items.select(items["item_id"].alias("item_id"), words_of(items["text"]).alias("w")).filter("item_id is not null")
    parts = wanted.select("item_id", "w", F.posexplode(shingle_hashes(F.col("w"), words)).alias("pos", "h"))
    parts = parts.select("item_id", "h", F.array_join(F.slice("w", F.col("pos") + 1, words), " ").alias("s"))
    parts = staged(parts.distinct(), "item-shingles")
    known = parts.select(F.col("h").alias("kh"), F.col("s").alias("ks")).distinct()
    if known.count() <= broadcast_rows:
        known = F.broadcast(known)

    split = docs.select(docs["doc_id"].cast("long").alias("doc_id"), words_of(docs["text"]).alias("w")).filter("doc_id is not null")
    seen = split.select("doc_id", "w", F.posexplode(shingle_hashes(F.col("w"), words)).alias("pos", "h"))
    same = F.array_join(F.slice("w", F.col("pos") + 1, words), " ") == F.col("ks")
    kept = seen.join(known, (F.col("h") == F.col("kh")) & same).select("doc_id", "h", F.col("ks").alias("s"))
    # two item shingles of one hash would be one element; the pair (hash, text) is what counts
    mark = F.xxhash64("h", "s")
    remains = kept.select("doc_id", mark.alias("e")).groupBy("doc_id").agg(F.sort_array(F.collect_set("e")).alias("es"))
    remains = staged(remains, "remains")
    sets = remains.groupBy("es").agg(F.min("doc_id").alias("set_id"))
    sets = staged(sets, "sets")
    things = parts.select("item_id", mark.alias("e")).groupBy("item_id").agg(F.sort_array(F.collect_set("e")).alias("es"))

    def signature(df: DataFrame, *keep: str) -> DataFrame:
        def least(i: int) -> Column:
            return F.array_min(F.transform("es", lambda e: F.xxhash64(e, F.lit(i))))

        low = F.array(*[least(i) for i in range(minima)])
        return df.select(*keep, "es", low.alias("sig"))

    def bands(r: Column) -> Column:
        """Keys of the bands of r minima; for r = 0 the elements themselves."""
        cut = F.when(r > 0, F.floor(F.lit(minima) / F.greatest(r, F.lit(1))).cast("int")).otherwise(F.lit(1))
        made = F.transform(F.sequence(F.lit(0), cut - 1), lambda b: F.xxhash64(b, F.slice("sig", b * r + 1, F.greatest(r, F.lit(1)))))
        return F.when(r > 0, made).otherwise(F.col("es"))

    size_class = F.ceil(F.log2(F.size("es"))).cast("int")  # sizes above 2**(c-1), up to 2**c
    left = signature(sets.withColumn("c", size_class), "set_id", "c")
    left = left.withColumn("r", F.explode(F.array(*[F.lit(r) for r in (0, 1, 2, 4)])))
    left = left.select("set_id", "c", "r", F.explode(bands(F.col("r"))).alias("key"))
    classes = F.explode(F.sequence(F.lit(0), F.lit(40)))
    n = F.size("es")
    right = signature(things, "item_id").withColumn("c", classes)
    upper = F.pow(F.lit(2.0), F.col("c"))
    right = right.filter(upper >= F.ceil(n * containment - 1e-9))  # a smaller remainder can't hold enough of the item
    share = n * containment / (upper + n * (1 - containment))
    right = right.withColumn("r", rows_per_band(share, minima, miss)).select("item_id", "c", "r", F.explode(bands(F.col("r"))).alias("key"))
    pairs = left.join(right, ["c", "r", "key"]).select("set_id", "item_id").distinct()

    shared = F.size(F.array_intersect("d.es", "i.es"))
    n_item = F.size("i.es")
    true = (
        pairs.alias("p").join(sets.alias("d"), "set_id").join(things.alias("i"), F.col("p.item_id") == F.col("i.item_id"))
        .select("d.es", "p.item_id", shared.alias("n_shared"), n_item.alias("n_item"))
        .filter(F.col("n_shared") >= F.ceil(F.col("n_item") * containment - 1e-9))
    )
    out = remains.join(true, "es")
    return out.select(
        "doc_id", "item_id", F.col("n_shared").cast("long").alias("n_shared"), F.col("n_item").cast("long").alias("n_item"),
        F.round(F.col("n_shared") / F.col("n_item"), 6).alias("containment"),
    )


def without_leaks(docs: DataFrame, items: DataFrame, words: int = 5, containment: float = 0.8) -> DataFrame:
    """The documents, all columns, that hold no item.

    Rows with null ids, and null or empty texts, stay; rows that repeat a doc_id are one text and all stay or all go. An
    empty table, or one without items, gives all rows back. Columns of any other names stay as they are.
    """
    bad = leaks(docs, items, words, containment).select(F.col("doc_id").alias("_k")).distinct()
    row = docs.select(F.col("doc_id").cast("long").alias("_k"), F.struct("*").alias("_d"))
    return row.join(bad, "_k", "left_anti").select(*[F.col("_d").getField(c).alias(c) for c in docs.columns])
