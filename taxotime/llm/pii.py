"""Personal data: base patterns, and contexts learned from what they find. DataFrame and SQL functions only.

Base: e-mail addresses, IP numbers, payment cards and telephone numbers, leftmost and non-overlapping for each kind.
Patterns are written so that a matcher walks a run of characters a fixed number of times: possessive repeats, and numbers
and local parts that start only where their run does (or where the last match ended). Places come from the lengths of
what lies between matches, block by block, and words before a phrase from the piece of text before it, so the work grows
with the length of a text and no faster.

Bootstrapping: every phrase of tokens with a digit or an at sign is an instance, the two words before it, of any length
and with no other phrase among them, are its pattern. Base entities are seeds. In turns, a pattern's confidence in a kind is the mean score of its distinct
instances, and an instance's score the noisy-or of its confident patterns. Phrases behind patterns of high confidence
and enough distinct seeds are new spans, unless they touch a base span.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import staged

KINDS = ("email", "ip", "card", "phone")
_EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
_IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
_CARD = r"[0-9](?:[ -]?[0-9])++"
_PHONE = r"\+[0-9][ ().0-9-]+[0-9]"
_BASE = {"email": (_EMAIL, "@"), "ip": (_IP, "."), "card": (_CARD, None), "phone": (_PHONE, "+")}
#: Parts of at most 255, with any zeros before.
_PART = r"0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
_TOKEN = r"[^\s0-9@]*+[0-9@]\S*+"
#: Phrases of tokens that hold a digit or an at sign.
_PHRASE = rf"(?<!\S){_TOKEN}(?: {_TOKEN})*+"
#: The last two words of what lies before a phrase.
_BEFORE = r"((?<!\S)\S++\s++\S++)\s*+$"
_BLOCK = 256  # matches placed together


def _quoted(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


def matches(pattern: str, hint: str | None = None) -> Column:
    """All matches in column ``text``; texts without ``hint`` aren't searched."""
    found = f"regexp_extract_all(text, {_quoted(pattern)}, 0)"
    return F.expr(f"CASE WHEN contains(text, {_quoted(hint)}) THEN {found} END" if hint else found)


def placed(found: str, pattern: str, words: bool = False) -> Column:
    """Matches in column ``found`` with their code points, from the lengths of what lies between; with ``words``, also the
    two words before each.

    Blocks of matches get their start from the lengths of the blocks before, so no array of all matches grows step by
    step."""
    span = f"array<struct<s:int,e:int,m:string{',w:string' if words else ''}>>"
    w = f", 'w', lower(regexp_extract(g, {_quoted(_BEFORE)}, 1))" if words else ""
    gaps = f"slice(split(text, {_quoted(pattern)}, -1), 1, size({found}))"
    pairs = f"zip_with({gaps}, {found}, (g, m) -> named_struct('g', length(g), 'm', m{w}))"
    blocks = f"transform(sequence(0, (size({found}) - 1) div {_BLOCK}), b -> slice(p, b * {_BLOCK} + 1, {_BLOCK}))"
    blocks = f"transform(array({pairs}), p -> {blocks})[0]"
    starts = "aggregate(bs, named_struct('at', 0, 'out', CAST(array() AS array<int>)), (acc, blk) -> named_struct('at', acc.at + aggregate(blk, 0, (n, x) -> n + x.g + length(x.m)), 'out', array_append(acc.out, acc.at)), acc -> acc.out)"
    step = (
        "named_struct('at', acc.at + x.g + length(x.m), 'out', array_append(acc.out, "
        f"named_struct('s', acc.at + x.g, 'e', acc.at + x.g + length(x.m), 'm', x.m{', ' + repr('w') + ', x.w' if words else ''})))"
    )
    made = f"flatten(zip_with(bs, {starts}, (blk, at) -> aggregate(blk, named_struct('at', at, 'out', CAST(array() AS {span})), (acc, x) -> {step}, acc -> acc.out)))"
    return F.expr(f"CASE WHEN size({found}) > 0 THEN transform(array({blocks}), bs -> {made})[0] ELSE CAST(array() AS {span}) END")


def _valid(kind: str) -> str:
    digits = "regexp_replace(x.m, '[^0-9]', '')"
    if kind == "ip":
        return f"x.m RLIKE {_quoted(rf'^{_PART}(?:[.]{_PART}){{3}}$')}"
    if kind == "phone":
        return f"length({digits}) BETWEEN 8 AND 15"
    if kind == "card":
        digit = f"CAST(substr({digits}, -i, 1) AS INT)"
        luhn = f"aggregate(sequence(1, length({digits})), 0, (acc, i) -> acc + IF(i % 2 = 1, {digit}, {digit} * 2 - IF({digit} > 4, 9, 0))) % 10 = 0"
        return f"length({digits}) BETWEEN 16 AND 19 AND IF(length({digits}) BETWEEN 16 AND 19, {luhn}, false)"
    return "true"


def scan(docs: DataFrame) -> DataFrame:
    """(row, doc_id, base, seen): base spans (kind number, start, end, text) and phrases with their words before."""
    df = docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.coalesce(docs["text"], F.lit("")).alias("text"))
    df = df.select("doc_id", "text", *[matches(p, hint).alias(f"f_{k}") for k, (p, hint) in _BASE.items()], matches(_PHRASE).alias("f_seen"))
    df = df.select("doc_id", *[placed(f"f_{k}", p).alias(f"p_{k}") for k, (p, _) in _BASE.items()], placed("f_seen", _PHRASE, True).alias("seen"))
    base = ", ".join(f"transform(filter(p_{k}, x -> {_valid(k)}), x -> named_struct('k', {n}, 's', x.s, 'e', x.e))" for n, k in enumerate(KINDS))
    return df.select(F.monotonically_increasing_id().alias("row"), "doc_id", F.expr(f"concat({base})").alias("base"), "seen")


def kind_of(phrase: DataFrame) -> DataFrame:
    """With ``k``, the kind of a phrase ``m`` that one base entity fills, but for punctuation around it, and ``clean``,
    whether no base entity is in it. A phrase is looked at by itself."""
    found = phrase
    for k, (p, hint) in _BASE.items():
        own = f"regexp_extract_all(m, {_quoted(p)}, 0)"
        own = f"CASE WHEN contains(m, {_quoted(hint)}) THEN {own} ELSE CAST(array() AS array<string>) END" if hint else own
        found = found.withColumn(f"f_{k}", F.expr(f"filter(transform({own}, y -> named_struct('m', y)), x -> {_valid(k)})"))
    count = sum((F.size(f"f_{k}") for k in KINDS[1:]), F.size(f"f_{KINDS[0]}"))
    size = F.length(F.concat(*[F.concat_ws("", F.col(f"f_{k}.m")) for k in KINDS]))
    kind = F.lit(None).cast("int")
    for n, k in enumerate(KINDS):
        kind = F.when(F.size(f"f_{k}") == 1, n).otherwise(kind)
    one = (count == 1) & (size * 2 > F.length("m"))
    return found.withColumns({"k": F.when(one, kind), "clean": count == 0}).drop(*[f"f_{k}" for k in KINDS])


def contexts(scanned: DataFrame, rounds: int = 3, confident: float = 0.8, seeds: int = 5) -> DataFrame:
    """(w, k, confidence): patterns that are confident of a kind, after ``rounds`` turns over the pattern-instance graph."""
    phrase = scanned.select(F.explode("seen").alias("x")).select("x.w", "x.m").filter("w != ''")
    edges = kind_of(phrase.distinct()).select("w", "m", "k")
    edges = staged(edges, "edges")
    size = edges.groupBy("w").agg(F.count(F.lit(1)).alias("n"), *[F.count(F.when(F.col("k") == i, 1)).alias(f"c{i}") for i in range(len(KINDS))])
    # patterns that can't reach the number of seeds are of no use in any turn
    hub = staged(size.filter(F.greatest(*[F.col(f"c{i}") for i in range(len(KINDS))]) >= seeds), "patterns")
    linked = staged(edges.join(hub, "w").select("w", "m", "k", "n"), "linked")
    score = hub.select("w", F.posexplode(F.array(*[F.col(f"c{i}") / F.col("n") for i in range(len(KINDS))])).alias("k2", "confidence"))
    for _ in range(rounds):
        good = score.filter(F.col("confidence") >= confident / 2)
        held = linked.filter("k IS NULL").join(good, "w").groupBy("m", "k2").agg((1 - F.exp(F.sum(F.log(F.greatest(1 - F.col("confidence"), F.lit(1e-9)))))).alias("s"))
        known = linked.filter("k IS NOT NULL").groupBy("w", F.col("k").alias("k2")).agg(F.count(F.lit(1)).cast("double").alias("s"))
        new = linked.filter("k IS NULL").join(held, "m").groupBy("w", "k2").agg(F.sum("s").alias("s"))
        total = known.unionByName(new).groupBy("w", "k2").agg(F.sum("s").alias("s"))
        score = staged(total.join(hub.select("w", "n"), "w").select("w", "k2", (F.col("s") / F.col("n")).alias("confidence")), "scores")
    counts = hub.select("w", F.posexplode(F.array(*[F.col(f"c{i}") for i in range(len(KINDS))])).alias("k2", "c"))
    sure = score.join(counts, ["w", "k2"]).filter((F.col("c") >= seeds) & (F.col("confidence") >= confident))
    return sure.groupBy("w").agg(F.max_by("k2", "confidence").alias("k"), F.max("confidence").alias("confidence"))


def find(docs: DataFrame, rounds: int = 3, confident: float = 0.8, seeds: int = 5) -> DataFrame:
    """(doc_id, base, spans): arrays of (kind number, start, end), by kind, then start; ``spans`` has the added ones too.

    Null and empty texts have no spans. Code points count from 0, ends are exclusive. Rows are told apart by themselves,
    so null and repeated ids each keep their own spans. Other columns are left behind; an empty table gives an empty one.
    """
    scanned = staged(scan(docs), "scanned")
    sure = staged(contexts(scanned, rounds, confident, seeds), "contexts")
    phrase = scanned.select("row", F.explode("seen").alias("x")).select("row", "x.w", "x.m", "x.s", "x.e").filter("w != ''")
    tail = F.length("m") - F.length(F.rtrim(F.col("m"), F.lit(".,;:!?)]}\"'")))
    new = kind_of(phrase.join(sure.select("w", F.col("k").alias("kind")), "w")).filter("clean")
    new = new.select("row", F.col("kind").alias("k"), "s", (F.col("e") - tail).alias("e"), F.lit(True).alias("new")).filter("e > s")
    # a base span that goes over several phrases isn't seen in one of them: new spans are held against it in one order
    near = scanned.join(new.select("row").distinct(), "row", "left_semi").select("row", F.explode("base").alias("b")).select("row", "b.k", "b.s", "b.e", F.lit(False).alias("new"))
    both = new.unionByName(near)
    up, down = Window.partitionBy("row").orderBy("s", "new"), Window.partitionBy("row").orderBy(F.col("s").desc(), F.col("new").desc())
    plain = F.when(~F.col("new"), F.col("e")), F.when(~F.col("new"), F.col("s"))
    both = both.withColumns({"_last": F.max(plain[0]).over(up), "_next": F.min(plain[1]).over(down)})
    free = F.col("new") & F.coalesce(F.col("_last") <= F.col("s"), F.lit(True)) & F.coalesce(F.col("_next") >= F.col("e"), F.lit(True))
    added = both.filter(free).groupBy("row").agg(F.collect_list(F.struct("k", "s", "e")).alias("added"))
    out = scanned.select("row", "doc_id", "base").join(added, "row", "left")
    return out.select("doc_id", "base", F.array_sort(F.concat("base", F.coalesce("added", F.array().cast("array<struct<k:int,s:int,e:int>>")))).alias("spans"))


def told(spans: str) -> Column:
    """Spans as kind:start:end, comma-joined."""
    names = ", ".join(f"'{k}'" for k in KINDS)
    return F.expr(f"array_join(transform({spans}, x -> concat_ws(':', array({names})[x.k], x.s, x.e)), ',')")


def report(docs: DataFrame) -> DataFrame:
    """The spans of each document as counts of base spans by kind, a digest of the base spans, and all spans told."""
    found = find(docs)
    counts = [F.expr(f"CAST(size(filter(base, x -> x.k = {i})) AS BIGINT)").alias(f"n_{k}") for i, k in enumerate(KINDS)]
    return found.select("doc_id", *counts, F.sha2(told("base").cast("binary"), 256).alias("base_sha256"), told("spans").alias("spans"))
