"""Pages to element trees, tokens and clickable elements."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.functions.tree import parse
from ugcminer.plans.runtime import ship

ATTRS = "array<struct<k:string,v:string>>"
NODE = f"struct<node:int,parent:int,tag:string,attrs:{ATTRS},text:string,depth:int,size:int>"
#: Rows that a kernel holds before it hands them on, so that a large page is not held together with others.
HELD = 20_000


def _nodes(html: str | None, max_nodes: int | None = None) -> list[dict]:
    t = parse(html, max_nodes)
    return [{"node": i, "parent": t.parent[i], "tag": t.tag[i], "attrs": [{"k": k, "v": v} for k, v in t.attrs[i]], "text": t.text[i], "depth": t.depth[i], "size": t.size[i]} for i in range(len(t))]


def parse_dom(html: Column, max_nodes: int | None = None) -> Column:
    """Array of nodes in preorder, of the whole page unless ``max_nodes`` cuts it; null and empty pages give an empty array."""

    @F.pandas_udf(f"array<{NODE}>")
    def udf(col: pd.Series) -> pd.Series:
        return col.map(lambda h: _nodes(h, max_nodes))

    return udf(html)


def dom_nodes(pages: DataFrame, key: str = "page_id", html: str = "html", max_nodes: int | None = None) -> DataFrame:
    """One row for each node. Meant for SQL users and small data; the extractors never shuffle nodes."""
    ship(pages.sparkSession)
    return pages.select(key, F.inline(parse_dom(F.col(html), max_nodes)))


def html_tokens(pages: DataFrame, key: str = "page_id", html: str = "html") -> DataFrame:
    """SQL-only tokens: position, tag, +1 for a start and -1 for an end, and the running depth (unclosed tags drift)."""
    stripped = F.regexp_replace(F.coalesce(html, F.lit("")), "(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->", "")
    found = F.regexp_extract_all(stripped, F.lit("</?[a-zA-Z][a-zA-Z0-9]*"), F.lit(0))
    t = pages.select(key, F.posexplode(found).alias("pos", "token"))
    step = F.when(F.col("token").startswith("</"), -1).otherwise(1)
    t = t.select(key, "pos", F.lower(F.regexp_replace("token", "^</?", "")).alias("tag"), step.alias("step"))
    return t.withColumn("depth", F.sum("step").over(Window.partitionBy(key).orderBy("pos")))


def tag_histogram(pages: DataFrame, html: str = "html") -> DataFrame:
    """Start tags of all pages, counted by tag without Python."""
    stripped = F.regexp_replace(F.coalesce(html, F.lit("")), "(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->", "")
    tags = F.explode(F.regexp_extract_all(stripped, F.lit("<([a-zA-Z][a-zA-Z0-9]*)"), F.lit(1)))
    return pages.select(tags.alias("t")).select(F.lower("t").alias("tag")).groupBy("tag").agg(F.count(F.lit(1)).alias("n"))


CLICKABLE = f"node int, tag string, attrs {ATTRS}, text string"


def clickables(pages: DataFrame, keep: Sequence[str] = ("page_id",), html: str = "html", tags: Sequence[str] = ("a", "button"), max_nodes: int | None = None) -> DataFrame:
    """Clickable elements of each page in order: ``keep``, node, tag, attrs, text (of the whole subtree). No shuffle."""
    ship(pages.sparkSession)
    wanted = frozenset(tags)
    src = pages.select(*keep, F.col(html).alias("__html"))
    out = T.StructType([f for f in src.schema if f.name != "__html"] + [*T._parse_datatype_string(CLICKABLE)])

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int32(), pa.string(), pa.list_(pa.struct([("k", pa.string()), ("v", pa.string())])), pa.string()]

        def batch(b: pa.RecordBatch, row: list[int], found: list[tuple]) -> pa.RecordBatch:
            at = pa.array(row, pa.int64())
            cols = [b.column(n).take(at) for n in b.schema.names if n != "__html"]
            return pa.RecordBatch.from_arrays(cols + [pa.array([f[j] for f in found], kind) for j, kind in enumerate(kinds)], out.names)

        for b in batches:
            row, found = [], []
            for k in range(b.num_rows):
                t = parse(b.column("__html")[k].as_py(), max_nodes)
                for i in range(len(t)):
                    if t.tag[i] in wanted:
                        row.append(k)
                        found.append((i, t.tag[i], [{"k": a, "v": v} for a, v in t.attrs[i]], t.span_text(i)))
                        if len(row) >= HELD:
                            yield batch(b, row, found)
                            row, found = [], []
            yield batch(b, row, found)

    return src.mapInArrow(kernel, out)


def node_codes(pages: DataFrame, kind: str = "structure", key: str = "page_id", html: str = "html", attr_order: str = "source") -> DataFrame:
    """One-dimensional signal of each page: ``structure`` ids, ``path`` codes or ``local`` structure codes, in preorder."""
    from ugcminer.functions import tree

    ship(pages.sparkSession)

    @F.pandas_udf("array<bigint>")
    def udf(col: pd.Series) -> pd.Series:
        def one(h: str | None) -> list[int]:
            t = tree.parse(h)
            if kind == "path":
                return tree.path_codes(t)
            ids = tree.structure_ids(t, attr_order)
            return tree.local_codes(ids, t) if kind == "local" else ids

        return col.map(one)

    return pages.select(key, udf(F.col(html)).alias("codes"))


def structure_counts(nodes: DataFrame) -> DataFrame:
    """Relational twin of the subtree miner, for SQL users: frequency of each structure id of exploded nodes.

    ``nodes`` needs page_id, node, size and struct_id; costs one shuffle, so it is for small data only.
    """
    return nodes.groupBy("page_id", "struct_id").agg(F.count(F.lit(1)).alias("freq"), F.max("size").alias("size"), F.sort_array(F.collect_list("node")).alias("occurrences"))
