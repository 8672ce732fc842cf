"""Trees from texts: lines of documents, turns of chats, and markup as it is found on the web."""

from __future__ import annotations

import hashlib
import html
import re
from collections.abc import Iterator
from decimal import ROUND_HALF_UP, Decimal

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treequery.functions.running import running
from treequery.functions.shipping import ship
from treequery.functions.staging import stage
from treequery.kernel.document import number
from treequery.sources.star import LONGEST_PLAIN, NODE_COLUMNS, fingerprint

SCALE = Decimal("0.000001")


def lines_tree(df: DataFrame, key: str, text: str, name: str, attrs: list[str], doc: Column, order: list[str], root: str, above: str = "root") -> DataFrame:
    """root -> name(attrs) -> line -> text, for each document; rows of one document in the given order.

    Numbers come from running sums within a document; a document that is a whole table is summed in chunks
    (see `running`), not in one task.
    """
    rows = df.select(doc.alias("doc_id"), F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).alias("t"), *(F.col(c) for c in order if c != key), *(F.col(a).cast("string").alias(f"a_{a}") for a in attrs))
    kept = F.map_filter(F.create_map(*(y for a in attrs for y in (F.lit(a), F.col(f"a_{a}")))), lambda _, v: v.isNotNull()) if attrs else F.create_map().cast("map<string,string>")
    rows = rows.withColumn("attrs", kept).withColumn("lines", F.split("t", "\n"))
    rows = rows.withColumn("size", (1 + F.size("attrs") + 2 * F.size("lines")).cast("long"))
    sort = [F.col("key") if c == key else F.col(c) for c in order]
    rows = running(rows, ["doc_id"], sort, sort[0], df, [doc], F.col(order[0]))
    start = (1 + F.col("before")).cast("long")
    nothing = F.lit(None).cast("string")
    own = rows.select(
        "doc_id", start.alias("node_id"), F.lit(0).cast("long").alias("parent_id"), (start + F.col("size") - 1).alias("end_id"), (F.col("rank") - 1).cast("long").alias("ord"), F.lit(1).alias("depth"),
        F.lit("E").alias("kind"), F.lit(name).alias("name"), "attrs", fingerprint(F.replace(F.col("t"), F.lit("\n"), F.lit(""))).alias("fp"), "key", F.col("rank").cast("int").alias("rank"), nothing.alias("text"), F.size("attrs").alias("n"), "lines",
    )
    none = F.create_map().cast("map<string,string>")
    cut = own.select("doc_id", "key", "n", F.col("node_id").alias("up"), F.posexplode("lines").alias("i", "line"))
    at = F.col("up") + 1 + F.col("n") + 2 * F.col("i")
    lines = cut.select(
        "doc_id", at.alias("node_id"), F.col("up").alias("parent_id"), (at + 1).alias("end_id"), (F.col("n") + F.col("i")).cast("long").alias("ord"), F.lit(2).alias("depth"),
        F.lit("E").alias("kind"), F.lit("line").alias("name"), none.alias("attrs"), fingerprint(F.col("line")).alias("fp"), "key", (F.col("i") + 1).alias("rank"), nothing.alias("text"),
    )
    texts = cut.where("line <> ''").select(
        "doc_id", (at + 1).alias("node_id"), at.alias("parent_id"), (at + 1).alias("end_id"), F.lit(0).cast("long").alias("ord"), F.lit(3).alias("depth"),
        F.lit("T").alias("kind"), F.lit("text").alias("name"), none.alias("attrs"), fingerprint(F.col("line")).alias("fp"), "key", F.lit(1).alias("rank"), F.col("line").alias("text"),
    )
    roots = rows.groupBy("doc_id").agg(F.sum("size").alias("s")).select(
        "doc_id", F.lit(0).cast("long").alias("node_id"), F.lit(None).cast("long").alias("parent_id"), F.col("s").alias("end_id"), F.lit(0).cast("long").alias("ord"), F.lit(0).alias("depth"),
        F.lit("E").alias("kind"), F.lit(root).alias("name"), none.alias("attrs"), F.concat(F.lit("@"), F.col("doc_id").cast("string")).alias("fp"), F.col("doc_id").alias("key"), F.lit(1).alias("rank"), nothing.alias("text"),
    )
    return roots.unionByName(own.select(*NODE_COLUMNS)).unionByName(lines).unionByName(texts)


#: Elements without content, and elements whose content is not markup.
VOID = frozenset("br meta img input link hr".split())
RAW = frozenset(("script", "style"))
_PIECE = re.compile(r"<!--.*?-->|<![^>]*>|<(/?)([A-Za-z][\w-]*)((?:\s+[\w-]+(?:\s*=\s*(?:\"[^\"]*\"|'[^']*'|[^\s>]+))?)*)\s*/?>|[^<]+|<", re.S)
_ATTR = re.compile(r"([\w-]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+)))?")


def parse_markup(text: str, unescape: bool = True) -> tuple[list[int], list[str], list[str], list[dict], list[str]]:
    """Parents, kinds, names, attributes and own texts of a page's nodes in preorder (attributes not as nodes).

    A p closes an open p; an end tag closes up to its match or is ignored; what is open at the end is closed there.
    """
    parent, kind, name, attrs, own = [-1], ["E"], ["doc"], [{}], [""]
    stack = [0]
    plain = html.unescape if unescape else lambda x: x

    def node(k: str, n: str, a: dict, t: str) -> int:
        parent.append(stack[-1])
        kind.append(k), name.append(n), attrs.append(a), own.append(t)
        return len(parent) - 1

    at = 0
    while at < len(text):
        m = _PIECE.match(text, at)
        at = m.end()
        tag = m.group(2)
        if tag is None:
            if not m.group(0).startswith("<!"):
                node("T", "text", {}, plain(m.group(0)))
            continue
        tag = tag.lower()
        if m.group(1):
            if any(name[s] == tag for s in stack[1:]):
                while name[stack.pop()] != tag:
                    pass
            continue
        if tag == "p" and any(name[s] == "p" for s in stack[1:]):
            while name[stack.pop()] != "p":
                pass
        found = {a.lower(): plain(b or c or d or "") for a, b, c, d in _ATTR.findall(m.group(3) or "")}
        u = node("E", tag, found, "")
        if tag in RAW:
            end = re.compile(f"</{tag}\\s*>", re.I).search(text, at)
            stop = end.start() if end else len(text)
            if stop > at:
                stack.append(u)
                node("T", "text", {}, text[at:stop])
                stack.pop()
            at = end.end() if end else len(text)
        elif tag not in VOID:
            stack.append(u)
    return parent, kind, name, attrs, own


def numbered_fingerprint(text: str) -> str:
    """As `fingerprint`, for one text."""
    if len(text) <= LONGEST_PLAIN:
        return "=" + text
    n = number(text)
    return f"#{len(text)}#{hashlib.sha256(text.encode()).hexdigest()}" + ("" if n is None or n.adjusted() >= 32 else f"#{n.quantize(SCALE, ROUND_HALF_UP):f}")


_MARKUP = "key long, node_id long, parent_id long, end_id long, ord long, depth int, kind string, name string, attrs map<string,string>, fp string, rank int, text string"


BATCH_NODES = 20_000


def page_rows(page: int, source: str, unescape: bool) -> list[list]:
    """The columns of one page's nodes."""
    parent, kind, name, attrs, own = parse_markup(source, unescape)
    n = len(parent)
    number, end, at = [0] * n, [0] * n, 0
    depth, place, ranks, places = [0] * n, [0] * n, [1] * n, {}
    last = list(range(n))
    for u in range(n - 1, 0, -1):
        last[parent[u]] = max(last[parent[u]], last[u])
    for u in range(n):
        number[u] = at
        at += 1 + len(attrs[u])
        if u:
            p = parent[u]
            depth[u] = depth[p] + 1
            place[u] = places.setdefault(p, len(attrs[p]))
            places[p] += 1
            ranks[u] = places[p, name[u]] = places.get((p, name[u]), 0) + 1
    for u in range(n):
        end[u] = number[last[u]] + len(attrs[last[u]])
    starts, total = [0], 0
    for t in own:
        total += len(t)
        starts.append(total)
    whole, prints = "".join(own), {}
    spans = [(starts[u], starts[last[u] + 1]) for u in range(n)]
    for a, b in spans:
        if (a, b) not in prints:  # elements around one and the same text share it
            prints[a, b] = numbered_fingerprint(whole[a:b])
    return [
        [page] * n, number, [None if p < 0 else number[p] for p in parent], end, place, depth, kind, name, [list(a.items()) for a in attrs],
        [prints[x] for x in spans], ranks, [t if k == "T" else None for t, k in zip(own, kind, strict=True)],
    ]


def markup_nodes(df: DataFrame, key: str, text: str, unescape: bool = True) -> DataFrame:
    """Nodes of each page; numbers within the page, the page's root being number 0.

    String values stay spans of the page's text: a fingerprint of each distinct span leaves the parser, and a text node's own text.
    """
    ship(df.sparkSession)

    names = [c.split()[0] for c in re.split(r", (?=\w+ )", _MARKUP)]
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.string(), pa.map_(pa.string(), pa.string()), pa.string(), pa.int32(), pa.string())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list] = [[] for _ in names]
        for batch in batches:
            for page, source in zip(*(batch.column(i).to_pylist() for i in range(2)), strict=True):
                for column, own in zip(held, page_rows(page, source or "", unescape), strict=True):
                    column += own
                if len(held[0]) >= BATCH_NODES:
                    yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(held, kinds, strict=True)], names=names)
                    held = [[] for _ in names]
        if held[0]:
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(held, kinds, strict=True)], names=names)

    return df.select(F.col(key).cast("long").alias("key"), F.col(text).alias("t")).mapInArrow(run, _MARKUP)


def web_tree(pages: DataFrame, unescape: bool = True) -> DataFrame:
    """A document for each page."""
    return markup_nodes(pages, "page_id", "html", unescape).select(F.col("key").alias("doc_id"), "*").select(*NODE_COLUMNS)


def web_forest(pages: DataFrame, unescape: bool = True) -> DataFrame:
    """All pages, in order of page_id, below one root."""
    nodes = stage(markup_nodes(pages, "page_id", "html", unescape))  # pages are parsed once
    sizes = nodes.where("node_id = 0").select(F.lit(0).cast("long").alias("doc_id"), "key", (F.col("end_id") + 1).alias("size"))
    placed = running(sizes, ["doc_id"], [F.col("key")], F.col("key"), pages, [], F.col("page_id")).select("key", "before", F.col("rank").alias("page_rank"))
    moved = nodes.join(placed, "key")
    is_page = F.col("node_id") == 0
    shift = 1 + F.col("before")
    below = moved.select(
        F.lit(0).cast("long").alias("doc_id"), (F.col("node_id") + shift).alias("node_id"), F.when(is_page, F.lit(0).cast("long")).otherwise(F.col("parent_id") + shift).alias("parent_id"),
        (F.col("end_id") + shift).alias("end_id"), F.when(is_page, F.col("page_rank") - 1).otherwise(F.col("ord")).alias("ord"), (F.col("depth") + 1).alias("depth"), "kind", "name", "attrs",
        "fp", "key", F.when(is_page, F.col("page_rank")).otherwise(F.col("rank")).cast("int").alias("rank"), "text",
    )
    root = sizes.agg(F.sum("size").alias("s")).select(
        F.lit(0).cast("long").alias("doc_id"), F.lit(0).cast("long").alias("node_id"), F.lit(None).cast("long").alias("parent_id"), F.col("s").alias("end_id"), F.lit(0).cast("long").alias("ord"), F.lit(0).alias("depth"),
        F.lit("E").alias("kind"), F.lit("web").alias("name"), F.create_map().cast("map<string,string>").alias("attrs"), F.lit("@web").alias("fp"), F.lit(0).cast("long").alias("key"), F.lit(1).alias("rank"), F.lit(None).cast("string").alias("text"),
    )
    return root.unionByName(below)


def markup_files(spark: SparkSession, path: str, unescape: bool = True) -> DataFrame:
    """A document for each markup file below a path that Spark can read; doc_id is a hash of the file's name, which `file` tells.

    Files are read whole, one to a row.
    """
    files = spark.read.text(path, wholetext=True).select(F.input_file_name().alias("file"), F.col("value").alias("html"))
    named = files.withColumn("page_id", F.xxhash64("file"))
    nodes = web_tree(named, unescape)
    return nodes.join(named.select(F.col("page_id").alias("doc_id"), "file"), "doc_id")
