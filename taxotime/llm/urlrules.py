"""URL rules judged by a cascade of Bloom filters, with DataFrame functions only.

A filter of level 1 holds the listed keys; level 2 holds the keys of the universe that level 1 wrongly admits; level 3
the listed keys that level 2 wrongly admits, and so on until a level admits nothing wrongly. A key is listed if the
first level that rejects it is an even one (or none does and the cascade has an odd number of levels). Over the universe
it was built for, which is every key that can be asked, that answer is exact, and no join is needed.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, staged

#: Rules (host, path, verdict).
RULES = [
    ("com", "/", "allow"),
    ("example.com", "/en/", "block"),
    ("www.example.com", "/en/", "allow"),
    ("net", "/es/", "block"),
    ("net", "/fr/", "block"),
]
_BITS = 7  # of a byte of a filter, so that each byte is an ASCII character
_BLOCK = 256  # bytes of a filter that come to the driver as one row


class TooLarge(ValueError):
    """A cascade whose filters are above their bound, or that doesn't settle in the levels it may have."""


@dataclass
class Level:
    size: int
    hashes: int
    salt: int
    data: bytes

    def admits(self, key: Column) -> Column:
        test = F.lit(True)
        for at in positions(key, self.size, self.hashes, self.salt):
            byte = F.ascii(F.substring(F.lit(self.data), at_byte(at) + 1, F.lit(1)).cast("string"))
            test = test & (bit_of(byte, (at % _BITS).cast("int")) == 1)
        return test


def at_byte(at: Column) -> Column:
    return F.floor(at / _BITS).cast("int")


def bit_of(byte: Column, n: Column) -> Column:
    return F.call_function("shiftright", byte, n).bitwiseAND(F.lit(1))


def positions(key: Column, size: int, hashes: int, salt: int) -> list[Column]:
    """Bit positions of a key by double hashing; levels have different salts, so keys alike in one part in the next."""
    h1, h2 = F.xxhash64(key, F.lit(2 * salt)), F.xxhash64(key, F.lit(2 * salt + 1)).bitwiseOR(F.lit(1))
    mask = F.lit((1 << 40) - 1)
    h1, h2 = h1.bitwiseAND(mask), h2.bitwiseAND(mask)
    return [F.pmod(h1 + h2 * F.lit(i), F.lit(size)).cast("long") for i in range(hashes)]


def build_level(keys: DataFrame, n: int, bits_per_key: int, hashes: int, salt: int, most_bytes: int) -> Level:
    """The filter of ``keys(key)``. Its bytes, whose number is checked against ``most_bytes``, go to the driver in blocks."""
    size = max(64, n * bits_per_key)
    if size // _BITS > most_bytes:
        raise TooLarge(f"a filter of {size // _BITS} bytes is above {most_bytes}")
    bits = keys.select(F.explode(F.array(*positions(F.col("key"), size, hashes, salt))).alias("at"))
    held = bits.groupBy(at_byte(F.col("at")).alias("byte")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1), (F.col("at") % _BITS).cast("int"))).alias("v"))
    block = held.groupBy(F.floor(F.col("byte") / _BLOCK).alias("block")).agg(F.map_from_entries(F.collect_list(F.struct((F.col("byte") % _BLOCK).cast("int"), "v"))).alias("m"))
    text = F.array_join(F.transform(F.sequence(F.lit(0), F.lit(_BLOCK - 1)), lambda i: F.char(F.coalesce(F.element_at("m", i), F.lit(0)).cast("bigint"))), "")
    data = bytearray(size // _BITS + 1 + _BLOCK)
    for r in block.select("block", text.alias("text")).toLocalIterator():
        data[r["block"] * _BLOCK : (r["block"] + 1) * _BLOCK] = r["text"].encode()
    return Level(size, hashes, salt, bytes(data))


class Cascade:
    """Exact membership in ``listed(key)`` for every key of ``universe(key)``; listed keys outside it count as in it."""

    def __init__(
        self, listed: DataFrame, universe: DataFrame, bits_per_key: int = 8, hashes: int = 3, most_bytes: int = 32 << 20, most_levels: int = 24
    ):
        inside = staged(listed.filter("key is not null").distinct(), "listed")
        outside = universe.filter("key is not null").distinct().join(inside, "key", "left_anti")
        outside = staged(outside, "universe")  # only for building: nothing is joined when keys are judged
        self.levels: list[Level] = []
        sides, counts = [inside, outside], [inside.count(), None]
        encode, n = 0, counts[0]
        while n and len(self.levels) < most_levels:
            level = build_level(sides[encode], n, bits_per_key, hashes, len(self.levels), most_bytes)
            self.levels.append(level)
            other = 1 - encode
            sides[other] = sides[other].filter(level.admits(F.col("key")))  # wrongly admitted: for the next level
            encode, n = other, sides[other].count()
        if n:
            raise TooLarge("the cascade did not settle")

    def has(self, key: Column) -> Column:
        """True if ``key`` is listed; null keys are not."""
        answer = F.lit(len(self.levels) % 2 == 1)
        for k in range(len(self.levels), 0, -1):
            answer = F.when(~self.levels[k - 1].admits(key), F.lit(k % 2 == 0)).otherwise(answer)
        return F.when(key.isNull(), F.lit(False)).otherwise(answer)


def url_parts(url: Column) -> tuple[Column, Column]:
    """(host, path): after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; then up to ``?`` or
    ``#``. Null urls and urls without ``://`` give two empty strings."""
    at = F.instr(url, "://")
    rest = F.substring(url, at + 3, F.length(url))
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    have = url.isNotNull() & (at > 0)
    return F.when(have, ascii_lower(host)).otherwise(F.lit("")), F.when(have, path).otherwise(F.lit(""))


def candidate_keys(host: Column, path: Column, path_lengths: list[int], host_parts: int) -> Column:
    """Every (host suffix + path prefix) key a rule could have: suffixes of up to ``host_parts`` labels, longest key first.

    Rules of other lengths do not exist, so the keys are complete; hosts of any number of labels have all their suffixes
    of that length looked at.
    """
    labels = F.split(host, r"\.")
    suffixes = F.transform(
        F.sequence(F.least(F.size(labels), F.lit(host_parts)), F.lit(1), F.lit(-1)),
        lambda n: F.concat_ws(".", F.slice(labels, -n, n)),
    )
    prefixes = F.array(*[F.substring(path, 1, n) for n in sorted(path_lengths, reverse=True)])
    prefixes = F.filter(prefixes, lambda p: F.length(p) > 0) if 0 not in path_lengths else prefixes
    keys = F.flatten(F.transform(suffixes, lambda s: F.transform(prefixes, lambda p: F.concat(s, p))))
    return F.array_distinct(keys)


def url_verdicts(
    pages: DataFrame, rules: list[tuple[str, str, str]] = RULES, default: str = "allow", id_col: str = "page_id",
    url_col: str = "url", method: str = "cascade", bits_per_key: int = 8, listed: DataFrame | None = None, listed_verdict: str = "block",
    most_bytes: int = 32 << 20,
) -> DataFrame:
    """(page_id, host, path, rule, verdict) for each page.

    ``rule`` is the longest rule that fits, by characters of host and path, else null; ``verdict`` is the rule's, else
    what the cascade says: ``listed_verdict`` for pages that a row of ``listed(host, path)``, a list of any length, fits, and
    ``default`` for the others. The keys asked of a cascade are exactly its universe: all host suffixes with all path
    prefixes of the corpus. With method "join", or where a cascade's filters would be above ``most_bytes``, the keys are
    joined with rules and list, with the same result. Null, empty and malformed urls have empty host and
    path, fit no rule and get ``default``. Repeated rows stay; an empty table gives an empty one; other columns are left.
    """
    spark = pages.sparkSession
    host, path = url_parts(F.col("_url"))
    base = pages.select(pages[id_col].alias("page_id"), pages[url_col].cast("string").alias("_url"))
    base = base.select("page_id", host.alias("host"), path.alias("path"))
    by_key = {h + p: v for h, p, v in rules}
    sets = []  # (listed keys, candidate keys of a page) of rules and list
    if rules:
        lengths, parts = sorted({len(p) for _, p, _ in rules}), max(h.count(".") + 1 for h, _, _ in rules)
        sets.append((spark.createDataFrame([(k,) for k in by_key], "key string"), candidate_keys(F.col("host"), F.col("path"), lengths, parts)))
    if listed is not None:
        rows = listed.select(F.coalesce("host", F.lit("")).alias("h"), F.coalesce("path", F.lit("")).alias("p")).filter("h != ''")
        shape = rows.agg(F.max(F.size(F.split("h", r"\."))).alias("parts"), F.collect_set(F.length("p")).alias("lengths")).first()  # different lengths are few
        if shape["parts"]:
            sets.append((rows.select(F.concat("h", "p").alias("key")), candidate_keys(F.col("host"), F.col("path"), shape["lengths"], shape["parts"])))
    pages = base.withColumns({f"k{i}": keys for i, (_, keys) in enumerate(sets)})
    pages = _by_cascade(pages, sets, bits_per_key, most_bytes) if method == "cascade" else _by_join(pages, sets)
    none = F.array().cast("array<string>")
    hits = F.col("h0") if rules else none
    extra = F.col(f"h{len(sets) - 1}") if len(sets) > bool(rules) else none
    best = F.element_at(F.array_sort(hits, lambda a, b: F.length(b) - F.length(a)), 1)
    rule = F.when(F.size(hits) > 0, best)
    own = F.element_at(F.create_map(*[F.lit(x) for kv in by_key.items() for x in kv]), rule) if rules else F.lit(None).cast("string")
    return pages.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(own, F.when(F.size(extra) > 0, F.lit(listed_verdict)), F.lit(default)).alias("verdict"))


def _by_cascade(pages: DataFrame, sets: list, bits_per_key: int, most_bytes: int) -> DataFrame:
    """Which candidate keys of each page are listed, by cascades; by joins if these would be too large."""
    out = pages
    try:
        for i, (listed, _) in enumerate(sets):
            cascade = Cascade(listed, pages.select(F.explode(f"k{i}").alias("key")), bits_per_key, most_bytes=most_bytes)
            out = out.withColumn(f"h{i}", F.filter(f"k{i}", lambda k: cascade.has(k)))
    except TooLarge:
        return _by_join(pages, sets)
    return out


def _by_join(pages: DataFrame, sets: list) -> DataFrame:
    """The same by joins: beyond the size that filters may have."""
    out = staged(pages.withColumn("_row", F.monotonically_increasing_id()), "pages")
    for i, (listed, _) in enumerate(sets):
        hits = out.select("_row", F.explode(f"k{i}").alias("key")).join(listed.distinct(), "key").groupBy("_row").agg(F.collect_set("key").alias(f"h{i}"))
        out = out.join(hits, "_row", "left").withColumn(f"h{i}", F.coalesce(f"h{i}", F.array().cast("array<string>")))
    return out
