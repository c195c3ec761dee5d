"""Multi-version resources: parsing, inheritance of validity and pertinence, the semantic index, assembly."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from html.parser import HTMLParser

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.timeline import valid_at
from ..schemas import ELEMENT, INDEX, UC, UC_SQL, conform

#: Tags without content. Fixed values.
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
#: Tags whose open element an equal or enclosing one closes. Fixed values.
_BLOCKS = ("address", "article", "aside", "blockquote", "div", "dl", "fieldset", "figure", "footer", "form", "h1", "h2", "h3", "h4", "h5", "h6", "header", "hr", "main", "nav", "ol", "pre", "section", "table", "ul")
CLOSES = {t: {"p"} for t in _BLOCKS} | {"p": {"p"}, "li": {"li", "p"}, "dt": {"dt", "dd", "p"}, "dd": {"dt", "dd", "p"}, "tr": {"tr", "td", "th", "p"}, "td": {"td", "th", "p"}, "th": {"td", "th", "p"}, "option": {"option"}, "footer": {"p", "li"}}


class _Tree(HTMLParser):
    """A tolerant reader: elements with pre, post, level, tag, attributes, own text; unclosed ones end with their parent."""

    def __init__(self, void: tuple[str, ...] = ()):
        super().__init__(convert_charrefs=True)
        self.void = VOID | set(void)
        self.nodes: list[dict] = []
        self.open: list[int] = []
        self.held: Counter = Counter()  # open elements by tag
        self.posts = 0

    def handle_starttag(self, tag, attrs):
        while self.open and self.nodes[self.open[-1]]["tag"] in CLOSES.get(tag, ()):
            self._end()
        up = self.open[-1] if self.open else -1
        self.nodes.append({"tag": tag, "attrs": {k: v or "" for k, v in attrs}, "pre": len(self.nodes) + 1, "post": 0, "lev": len(self.open) + 1, "up": up, "text": []})
        self.open.append(len(self.nodes) - 1)
        self.held[tag] += 1
        if tag in self.void:
            self._end()

    def handle_startendtag(self, tag, attrs):
        self.handle_starttag(tag, attrs)
        if tag not in self.void:
            self._end()

    def handle_endtag(self, tag):
        if self.held[tag]:
            while self._end() != tag:
                pass

    def handle_data(self, data):
        if self.open and data.strip():
            self.nodes[self.open[-1]]["text"].append(data.strip())

    def _end(self) -> str:
        node = self.nodes[self.open.pop()]
        self.held[node["tag"]] -= 1
        self.posts += 1
        node["post"] = self.posts
        return node["tag"]

    def read(self, text: str) -> list[dict]:
        self.feed(text)
        self.close()
        while self.open:
            self._end()
        return self.nodes


def elements_of(text: str | None, void: tuple[str, ...] = ()) -> list[dict]:
    """The elements of a text; ``void`` names further tags without content."""
    return _Tree(void).read(text or "")


_HTML = "resource_id bigint, elem_id string, parent_elem string, elem_pre bigint, elem_post bigint, elem_lev int, tag string, path string, attrs map<string,string>, content string"


def parse_html(df: DataFrame, id_col: str, html_col: str) -> DataFrame:
    """The element tree of each page, unclosed and void tags put right the same way every time. Null pages have none."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for rid, text in zip(pdf.iloc[:, 0], pdf.iloc[:, 1]):
                nodes, paths = elements_of(text), []
                for n in nodes:
                    paths.append((paths[n["up"]] if n["up"] >= 0 else "") + "/" + n["tag"])
                    up = f"e{nodes[n['up']]['pre']}" if n["up"] >= 0 else None
                    rows.append((rid, f"e{n['pre']}", up, n["pre"], n["post"], n["lev"], n["tag"], paths[-1], n["attrs"], " ".join(n["text"])))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in _HTML.split(", ")])

    return df.select(F.col(id_col).cast("bigint"), F.col(html_col)).mapInPandas(run, _HTML)


@dataclass(frozen=True)
class Markup:
    """The names that versions, validity and relevance have in a kind of documents."""

    version: str = "version"
    number: str = "number"
    scope: str = "pertinence"
    valid: tuple[str, str, str] = ("valid", "from", "to")
    applies: tuple[str, str, str] = ("applies", "to", "also")


def parse_versioned_xml(df: DataFrame, id_col: str, xml_col: str, times: dict[str, str] | None = None, markup: Markup = Markup()) -> DataFrame:
    """Element versions from markup in which an element holds versions of itself, and these a scope with a validity (from,
    to) and the classes it applies to (in place of what is inherited, or besides it; names apart by blanks or commas). The
    elements of validity and classes may be left unclosed. ``times`` gives meaning to symbolic times; UC is the open end.
    Codes are those of the element versions among themselves. Null and empty texts have no elements."""
    known = {"UC": "9999-12-31 00:00:00", **(times or {})}

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for rid, text in zip(pdf.iloc[:, 0], pdf.iloc[:, 1]):
                nodes = elements_of(text, (markup.valid[0], markup.applies[0]))
                kids: dict[int, list[int]] = {}
                for i, n in enumerate(nodes):
                    kids.setdefault(n["up"], []).append(i)
                made: list[dict] = []
                count = [0]

                def visit(i: int, parent: tuple | None, lev: int) -> None:
                    node = nodes[i]
                    name = (parent[0] + "/" if parent else "") + node["tag"]
                    for v in (k for k in kids.get(i, []) if nodes[k]["tag"] == markup.version):
                        row = {"resource_id": rid, "elem_id": name, "parent_elem": parent and parent[0], "parent_version": parent and parent[1], "tag": node["tag"],
                               "version": int(nodes[v]["attrs"].get(markup.number, 1)), "elem_pre": len(made) + 1, "elem_lev": lev, "own_from": None, "own_to": None,
                               "applies_to": None, "applies_also": None, "content": " ".join(nodes[v]["text"]), "attrs": {k: x for k, x in nodes[v]["attrs"].items() if k != markup.number}}
                        made.append(row)
                        for p in (k for k in kids.get(v, []) if nodes[k]["tag"] == markup.scope):
                            for a in kids.get(p, []):
                                at = nodes[a]["attrs"]
                                if nodes[a]["tag"] == markup.valid[0]:
                                    row["own_from"], row["own_to"] = (known.get(at.get(x), at.get(x)) for x in markup.valid[1:])
                                for key, col in zip(markup.applies[1:], ("applies_to", "applies_also")):
                                    if nodes[a]["tag"] == markup.applies[0] and key in at:
                                        row[col] = (row[col] or []) + at[key].replace(",", " ").split()
                        for k in kids.get(v, []):
                            if nodes[k]["tag"] != markup.scope:
                                visit(k, (name, row["version"]), lev + 1)
                        count[0] += 1
                        row["elem_post"] = count[0]

                for top in kids.get(-1, []):
                    visit(top, None, 1)
                rows += made
            out = pd.DataFrame(rows, columns=[c.split()[0] for c in _PARSED.split(", ")])
            yield out

    parsed = df.select(F.col(id_col).cast("bigint"), F.col(xml_col)).mapInPandas(run, _PARSED)
    return conform(parsed.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("own_from", "own_to")}), ELEMENT)


_PARSED = ELEMENT.replace("timestamp_ntz", "string")


def parse_attributes(df: DataFrame, id_col: str, html_col: str, attribute: str = "data-class") -> DataFrame:
    """(resource_id, elem_id, class_id) from markup that names classes in an attribute of elements."""
    e = parse_html(df, id_col, html_col)
    named = F.split(F.element_at("attrs", attribute), r"[\s,]+")
    return e.filter(F.element_at("attrs", attribute).isNotNull()).select("resource_id", "elem_id", F.explode(named).alias("class_id"))


def is_inherited(own: str = "applies_to") -> Column:
    """Whether an element version takes a value over from above: it has none of its own."""
    return F.col(own).eqNullSafe(F.lit(None))


_EFFECTIVE = "resource_id bigint, elem_id string, version int, elem_pre bigint, elem_post bigint, elem_lev int, tag string, content string, valid_from timestamp_ntz, valid_to timestamp_ntz, classes array<string>"


def inherited(elements: DataFrame, strict: bool = True) -> DataFrame:
    """Each element version with its effective period and classes.

    Validity comes from the nearest version at or above it that has its own; with ``strict`` it is cut to what the
    versions above allow. Classes are those of the nearest version at or above that redefines them, with all added at or
    below that. Resources are dealt out and read in document order over one stack of open elements, which goes on from batch
    to batch: the work grows with the elements and memory with the nesting, however large a resource is.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        resource, stack = None, []
        for batch in batches:
            rid, pre, post, own_from, own_to, to, also = (batch.column(c).to_pylist() for c in ("resource_id", "elem_pre", "elem_post", "own_from", "own_to", "applies_to", "applies_also"))
            starts, ends, classes = [], [], []
            for k in range(batch.num_rows):
                if rid[k] != resource:
                    resource, stack = rid[k], []
                while stack and stack[-1][0] < post[k]:
                    stack.pop()
                _, f, t, up = stack[-1] if stack else (0, None, None, ())
                if own_from[k] is not None:
                    f, t = (max(x for x in (f, own_from[k]) if x) if strict else own_from[k]), (t if strict else None)
                if own_to[k] is not None and (strict or own_from[k] is not None):
                    t = min(x for x in (t, own_to[k]) if x) if strict else own_to[k]
                held = tuple(dict.fromkeys((*(up if to[k] is None else to[k]), *(also[k] or ()))))
                stack.append((post[k], f, t, held))
                starts.append(f)
                ends.append(UC if t is None else t)
                classes.append(list(held))
            cols = [batch.column(c) for c in ("resource_id", "elem_id", "version", "elem_pre", "elem_post", "elem_lev", "tag", "content")]
            cols += [pa.array(starts, pa.timestamp("us")), pa.array(ends, pa.timestamp("us")), pa.array(classes, pa.list_(pa.string()))]
            yield pa.RecordBatch.from_arrays(cols, names=names)

    names = [c.split()[0] for c in _EFFECTIVE.split(", ")]
    dealt = elements.repartition("resource_id").sortWithinPartitions("resource_id", "elem_pre")
    return dealt.mapInArrow(run, _EFFECTIVE)


def index(effective: DataFrame, ontology: Column | str = "onto") -> DataFrame:
    """One row for each class of each element version: what is stored is the stable id, never a code."""
    o = F.lit(ontology) if isinstance(ontology, str) else ontology
    e = effective.filter("valid_from < valid_to").withColumn("class_id", F.explode("classes")).withColumn("ontology", o)
    return conform(e, INDEX)


def dimensions(df: DataFrame, dims: str, refs: str, keep: list[str]) -> DataFrame:
    """Several temporal and semantic dimensions in map columns, as rows (dimension, valid_from, valid_to, ontology, class_id).

    ``dims``: map of dimension to struct(from, to); ``refs``: map of hierarchy to classes."""
    a = df.select(*keep, F.explode(dims).alias("dimension", "period"), F.col(refs).alias("_refs"))
    b = a.select(*keep, "dimension", F.col("period.from").alias("valid_from"), F.col("period.to").alias("valid_to"), F.explode("_refs").alias("ontology", "_ids"))
    return b.select(*keep, "dimension", "valid_from", "valid_to", "ontology", F.explode("_ids").alias("class_id"))


def at_time(effective: DataFrame, at) -> DataFrame:
    return effective.filter(valid_at(at))


def consolidated(effective: DataFrame) -> DataFrame:
    return effective.filter(F.col("valid_to") == F.expr(UC_SQL))


def assemble(selected: DataFrame) -> DataFrame:
    """(resource_id, elements): what qualifies of a resource, in document order, with how deep each element lies."""
    one = F.struct("elem_pre", "elem_lev", "elem_id", "version", "content")
    return selected.groupBy("resource_id").agg(F.array_sort(F.collect_list(one)).alias("elements"))


def in_document_order(elements: DataFrame) -> DataFrame:
    return elements.orderBy("resource_id", "elem_pre", "version")
