"""Trees from markup text (pages, XML), and back to markup.

A row of text becomes the nodes of its document below a common root. Elements nest until they are closed; a
closing tag closes the nearest open element of its name and all inside it, and is ignored if there is none;
void elements hold nothing; the bodies of script and style are text. Comments, declarations and processing
instructions are dropped; attributes and text become nodes if asked for.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from html import unescape

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import nodes_of

# Elements without content, and elements whose content is text.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
RAW = frozenset(("script", "style"))

_TOKEN = re.compile(r"<!--.*?(?:-->|$)|<[!?][^>]*>|<(/?)([A-Za-z_][\w:.-]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)>", re.S)
_ATTR = re.compile(r"([\w:.-]+)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+)")
SPAN = 10**6


def parse(text: str, xml: bool = False) -> Iterator[tuple[str, str, int, str | None]]:
    """(kind, tag, depth, value) in document order; depth 0 is an outermost element."""
    open_: list[str] = []
    at = 0
    while m := _TOKEN.search(text, at):
        if (between := text[at : m.start()]).strip():
            yield "text", "#text", len(open_), unescape(between)
        at = m.end()
        if m[2] is None:
            continue
        tag = m[2] if xml else m[2].lower()
        if m[1]:
            if tag in open_:
                del open_[len(open_) - 1 - open_[::-1].index(tag) :]
            continue
        yield "element", tag, len(open_), None
        for k, v in _ATTR.findall(m[3]):
            yield "attr", "@" + k, len(open_) + 1, unescape(v.strip("\"'"))
        if m[3].rstrip().endswith("/") and xml or not xml and tag in VOID:
            continue
        if not xml and tag in RAW:
            end = re.compile(rf"</{tag}\s*>", re.I).search(text, at)
            body = text[at : end.start() if end else len(text)]
            if body.strip():
                yield "text", "#text", len(open_) + 1, body
            at = end.end() if end else len(text)
            continue
        open_.append(tag)
    if text[at:].strip():
        yield "text", "#text", len(open_), unescape(text[at:])


def tree_from_markup(df: DataFrame, doc_id: str, text: str, root: str = "site", top: str = "page", kinds: tuple[str, ...] = ("element",), xml: bool = False, max_level: int | None = None) -> DataFrame:
    """root -> top (one for each row) -> the nodes of the text. Node ids: doc_id * SPAN + place in the document."""
    keep = frozenset(kinds)

    def run(batches):
        for batch in batches:
            out: list[list] = [[] for _ in range(9)]

            def put(*row):
                for c, v in zip(out, row):
                    c.append(v)

            for doc, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                if doc is None:
                    continue
                base = doc * SPAN
                anc, tags = [-1, base], [root, top]
                recs = [0, int(root == top)]  # how often the most repeated tag repeats, for each node above
                put(doc, base, top, "element", 0, None, anc, tags, recs[-1])
                place, counts = 0, {}
                for kind, tag, depth, value in parse(body or "", xml):
                    if kind not in keep:
                        continue
                    place += 1
                    anc, tags = [*anc[: depth + 2], base + place], [*tags[: depth + 2], tag]
                    recs = [*(up := recs[: depth + 2]), max(up[-1], tags.count(tag) - 1)]
                    n = counts[anc[-2]] = counts.get(anc[-2], -1) + 1
                    if max_level is None or len(anc) - 1 <= max_level:
                        put(doc, base + place, tag, kind, n, value, anc, tags, recs[-1])
            kinds_ = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.string(), pa.list_(pa.int64()), pa.list_(pa.string()), pa.int32()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds_)], names=["doc_id", "node_id", "tag", "kind", "ord", "value", "anc", "anc_tags", "rec_level"])

    texts, tasks = df.select(F.col(doc_id).cast("long"), text), 2 * df.sparkSession.sparkContext.defaultParallelism
    if not df.isStreaming and texts.rdd.getNumPartitions() < tasks:  # parsing takes longer than dealing out a few texts
        texts = texts.repartition(tasks)
    body = texts.mapInArrow(run, "doc_id long, node_id long, tag string, kind string, ord int, value string, anc array<long>, anc_tags array<string>, rec_level int")
    first = df.sparkSession.range(1).select(F.lit(-1).cast("long").alias("node_id"), F.lit(root).alias("tag"), F.array(F.lit(-1).cast("long")).alias("anc"), F.array(F.lit(root)).alias("anc_tags"))
    return nodes_of(first).unionByName(nodes_of(body.withColumn("num", F.expr("try_cast(value as double)"))))


def tree_pages(spark: SparkSession, sf_dir: str, max_level: int | None = None, kinds: tuple[str, ...] = ("element",)) -> DataFrame:
    """site -> page -> html -> ...; with ``max_level`` deeper nodes are cut."""
    return tree_from_markup(spark.read.parquet(f"{sf_dir}/pages.parquet"), "page_id", "html", kinds=kinds, max_level=max_level)


def tree_from_xml(spark: SparkSession, path: str, row_tag: str, kinds: tuple[str, ...] = ("element",)) -> DataFrame:
    """One document for each element ``row_tag`` of XML files, found by splitting at its end tag."""
    end = f"</{row_tag}>"
    raw = spark.read.option("lineSep", end).text(path).where(F.col("value").contains(f"<{row_tag}"))
    body = F.concat(F.regexp_extract("value", rf"(?s)<{re.escape(row_tag)}[\s>].*", 0), F.lit(end))
    rows = raw.select(F.pmod(F.xxhash64(body), F.lit(10**11)).alias("doc"), body.alias("body"))
    return tree_from_markup(rows, "doc", "body", root="file", top="record", kinds=kinds, xml=True)


def tree_from_json(df: DataFrame, doc_id: str, column: str, root: str = "store", top: str = "object") -> DataFrame:
    """root -> top (one for each row) -> a leaf for each key of a flat JSON object."""
    top_id = F.col("_doc") * SPAN
    base = df.select(F.col(doc_id).cast("long").alias("_doc"), F.from_json(column, "map<string,string>").alias("_map"))
    tops = base.select(F.col("_doc").alias("doc_id"), top_id.alias("node_id"), F.lit(top).alias("tag"), F.array(F.lit(-1).cast("long"), top_id).alias("anc"), F.array(F.lit(root), F.lit(top)).alias("anc_tags"))
    kv = base.select("_doc", F.posexplode(F.array_sort(F.map_entries("_map"))).alias("i", "e"))
    leaf = top_id + F.col("i") + 1
    rows = kv.select(F.col("_doc").alias("doc_id"), leaf.alias("node_id"), F.col("e.key").alias("tag"), F.col("i").alias("ord"), F.col("e.value").alias("value"), F.expr("try_cast(e.value as double)").alias("num"), F.array(F.lit(-1).cast("long"), top_id, leaf).alias("anc"), F.array(F.lit(root), F.lit(top), F.col("e.key")).alias("anc_tags"))
    first = df.sparkSession.range(1).select(F.lit(-1).cast("long").alias("node_id"), F.lit(root).alias("tag"), F.array(F.lit(-1).cast("long")).alias("anc"), F.array(F.lit(root)).alias("anc_tags"))
    return nodes_of(first).unionByName(nodes_of(tops)).unionByName(nodes_of(rows))


def tree_to_xml(nodes: DataFrame, level: int = 1) -> DataFrame:
    """(node_id, xml) for each subtree whose root stands at ``level``. Subtrees are serialised one by one."""
    top = F.get("anc", F.lit(level))
    rows = nodes.where(F.col("level") >= level).select(top.alias("top"), "node_id", "tag", "kind", "level", "ord", "value", "anc")

    def run(group: pa.Table) -> pa.Table:
        from xml.sax.saxutils import escape, quoteattr

        rows = sorted(group.to_pylist(), key=lambda r: r["anc"])
        inner: dict[int, list[str]] = {}
        attrs: dict[int, list[str]] = {}
        text = ""
        for r in reversed(rows):
            up = r["anc"][-2] if len(r["anc"]) > 1 else None
            if r["kind"] == "attr":
                attrs.setdefault(up, []).insert(0, f" {r['tag'][1:]}={quoteattr(r['value'] or '')}")
                continue
            if r["kind"] == "text":
                text = escape(r["value"] or "")
            else:
                body = "".join(reversed(inner.pop(r["node_id"], [])))
                text = f"<{r['tag']}{''.join(attrs.pop(r['node_id'], []))}>{escape(r['value'] or '')}{body}</{r['tag']}>"
            inner.setdefault(up, []).append(text)
        return pa.table({"node_id": pa.array([rows[0]["anc"][level]], pa.int64()), "xml": [text]})

    return rows.groupBy("top").applyInArrow(run, "node_id long, xml string")


