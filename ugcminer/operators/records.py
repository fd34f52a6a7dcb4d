"""Record sections of pages, by the invariant method or one of its rivals: one pass, no shuffle."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.functions import rivals, tree
from ugcminer.operators.dom import HELD
from ugcminer.plans.runtime import ship

METHODS = ("invariants", "sequences", "path", "alignment", "signal", "program", "siblings")
RECORD = "struct<record:int,node:int,key:string,parent_record:int,own_text:string>"
SECTION = f"section_id int, root_node int, pattern_freq int, pattern_size int, n_records int, invariant_path string, records array<{RECORD}>, attr_text string, source_text string, block array<double>, truncated boolean"


@dataclass(frozen=True)
class Extraction:
    """Parameters of record extraction; thresholds are inclusive. Pages are read whole unless ``max_nodes`` cuts and flags them."""

    method: str = "invariants"
    min_freq: int = 10
    min_size: int = 10
    stop: str = "lca"
    overlap: str = "disjoint"
    attr_order: str = "source"
    key_attr: str = "id"
    split: bool = True
    max_nodes: int | None = None


def page_sections(html: str | None, cfg: Extraction) -> tuple[tree.Tree, list[tree.Section]]:
    """All record sections of one page, ranked."""
    t = tree.parse(html, cfg.max_nodes)
    if cfg.method in ("invariants", "sequences", "path"):
        if cfg.method == "invariants":
            patterns = tree.mine_subtrees(t, tree.structure_ids(t, cfg.attr_order), cfg.min_freq, cfg.min_size)
        else:
            codes = tree.path_codes(t) if cfg.method == "path" else tree.structure_ids(t, cfg.attr_order)
            patterns = tree.mine_sequences(codes, cfg.min_freq, cfg.min_size, cfg.overlap)
        return t, tree.sections(t, patterns, cfg.stop, cfg.min_freq, cfg.split)
    found = {"alignment": rivals.subtree_alignment, "signal": rivals.path_signal, "program": rivals.path_program, "siblings": rivals.sibling_groups}[cfg.method](t)
    for s in found:
        s.records = sorted(s.records)
    return t, found


def prefilter(html: Column, cfg: Extraction) -> Column:
    """Sound bound before parsing: a page with fewer start tags than min_freq * min_size holds no frequent subtree."""
    if cfg.method != "invariants":
        return F.lit(True)
    return F.regexp_count(html, F.lit("<[a-zA-Z]")) >= cfg.min_freq * cfg.min_size


def extract_sections(pages: DataFrame, cfg: Extraction = Extraction(), keep: Sequence[str] = ("page_id",), html: str = "html", max_sections: int | None = None) -> DataFrame:
    """One row for each record section. Null and empty pages have none; scan, filter and one Arrow pass, no exchange."""
    if cfg.method not in METHODS:
        raise ValueError(f"method must be one of {METHODS}")
    ship(pages.sparkSession)
    src = pages.filter(F.col(html).isNotNull() & prefilter(F.col(html), cfg)).select(*keep, F.col(html).alias("__html"))
    extra = T._parse_datatype_string(SECTION)
    out = T.StructType([f for f in src.schema if f.name != "__html"] + [*extra])
    record = pa.struct([("record", pa.int32()), ("node", pa.int32()), ("key", pa.string()), ("parent_record", pa.int32()), ("own_text", pa.string())])
    kinds = [pa.int32()] * 5 + [pa.string(), pa.list_(record), pa.string(), pa.string(), pa.list_(pa.float64()), pa.bool_()]

    def rows_of(h: str) -> Iterator[tuple]:
        t, found = page_sections(h, cfg)
        for n, s in enumerate(found[:max_sections]):
            up, own = tree.nesting(t, s.records), tree.own_texts(t, s.records)
            recs = [{"record": k, "node": i, "key": dict(t.attrs[i]).get(cfg.key_attr), "parent_record": p, "own_text": x} for k, (i, p, x) in enumerate(zip(s.records, up, own, strict=True))]
            root = max(0, s.root)
            path = " < ".join(f"{tag}[{','.join(names)}]" for tag, names in s.path)
            yield n, s.root, s.freq, s.size, len(recs), path, recs, tree.attribute_text(t, root), tree.source_terms(t, root), tree.block_features(t, root, s.records), t.truncated

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def batch(part: pa.RecordBatch, row: list[int], found: list[tuple]) -> pa.RecordBatch:
            at = pa.array(row, pa.int64())
            cols = [part.column(n).take(at) for n in part.schema.names if n != "__html"]
            return pa.RecordBatch.from_arrays(cols + [pa.array([f[j] for f in found], kind) for j, kind in enumerate(kinds)], out.names)

        for b in batches:
            for start in range(0, b.num_rows, 256):
                part = b.slice(start, 256)
                row, found, held = [], [], 0
                for k in range(part.num_rows):
                    for new in rows_of(part.column("__html")[k].as_py()):
                        row.append(k)
                        found.append(new)
                        held += len(new[6])
                        if held >= HELD:
                            yield batch(part, row, found)
                            row, found, held = [], [], 0
                yield batch(part, row, found)

    return src.mapInArrow(kernel, out)


PATTERN = "rank int, freq int, size int, occurrences array<int>"


def frequent_patterns(pages: DataFrame, kind: str = "subtrees", min_freq: int = 10, min_size: int = 10, keep: Sequence[str] = ("page_id",), html: str = "html", signal: str = "structure", overlap: str = "disjoint", longest: int = 3) -> DataFrame:
    """Closed frequent patterns of each page, ranked: ``keep``, rank, freq, size, occurrences (first nodes).

    ``subtrees``: complete subtrees by structure id; ``sequences``: runs of the ``structure`` or ``path`` signal by suffix
    array, ``overlap`` being disjoint or raw; ``siblings``: runs of two to ``longest`` adjacent siblings. No exchange.
    """
    ship(pages.sparkSession)
    src = pages.filter(F.col(html).isNotNull()).select(*keep, F.col(html).alias("__html"))
    out = T.StructType([f for f in src.schema if f.name != "__html"] + [*T._parse_datatype_string(PATTERN)])

    def mined(h: str) -> list[tree.Pattern]:
        t = tree.parse(h)
        ids = tree.structure_ids(t)
        if kind == "sequences":
            return tree.mine_sequences(tree.path_codes(t) if signal == "path" else ids, min_freq, min_size, overlap)
        return tree.mine_sibling_runs(t, ids, longest, min_freq, min_size) if kind == "siblings" else tree.mine_subtrees(t, ids, min_freq, min_size)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int32(), pa.int32(), pa.int32(), pa.list_(pa.int32())]
        for b in batches:
            row, found = [], []
            for k, h in enumerate(b.column("__html").to_pylist()):
                for r, p in enumerate(mined(h)):
                    row.append(k)
                    found.append((r, p.freq, p.size, list(p.at)))
            at = pa.array(row, pa.int64())
            cols = [b.column(n).take(at) for n in b.schema.names if n != "__html"]
            yield pa.RecordBatch.from_arrays(cols + [pa.array([f[j] for f in found], x) for j, x in enumerate(kinds)], out.names)

    return src.mapInArrow(kernel, out)


def records(sections: DataFrame, keep: Sequence[str] = ("page_id",)) -> DataFrame:
    """One row for each record: ``keep``, section_id, root_node, record, node, key, parent_record (-1 at the top), own_text."""
    return sections.select(*keep, "section_id", "root_node", F.inline("records"))


def extract_records(pages: DataFrame, cfg: Extraction = Extraction(), keep: Sequence[str] = ("page_id",)) -> DataFrame:
    return records(extract_sections(pages, cfg, keep), keep)


def thread_tree(sections: DataFrame, keep: Sequence[str] = ("page_id",)) -> DataFrame:
    """Records with their ``level`` in the thread, 0 at the top; parents precede replies, so one fold finds all levels."""
    levels = F.aggregate("records", F.array().cast("array<int>"), lambda done, r: F.concat(done, F.array(F.when(r["parent_record"] < 0, 0).otherwise(F.get(done, r["parent_record"]) + 1))))
    both = F.arrays_zip("records", levels.alias("level"))
    return sections.select(*keep, "section_id", "root_node", F.inline(both)).select(*keep, "section_id", "root_node", "records.*", "level")
