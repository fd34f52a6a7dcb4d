"""Main text of web pages: page differencing between neighbours in URL order.

1. Each page is read once into lines; only what is never shown as text (head, scripts, styles, controls) is left out. A part
   that markup sets apart (navigation, headers and footers, asides, forms, articles inside an article, or a class, id or
   role with a word for such a part) is one unit, compared by its place: the tags above it and its own tag, class and id
   without digits, as a template fills its menus and adverts with other words on each page. Every other line is a unit,
   compared by its words.
2. Within a host, pages with the same lines outside parts are folded into one, and so are captures of one address. Each
   page is paired with the two nearest others in path order, found by rank: ranks are dealt into cells of ``CELL`` that
   overlap by two, so no window holds a hot host or directory, and the pairs don't depend on how the table is partitioned.
3. The units of a pair are aligned by a longest common subsequence (bit-parallel, in linear space). What a page shares with
   both neighbours is template and goes; what it shares with neither is its own and stays. Tags only protect (lines inside
   an article or main element stay, so they are not aligned) and settle what the alignment leaves open: parts shared with
   one neighbour go, as do those that HTML itself or a whole class, id or role names, also where no neighbour has them. A
   class with such a word in it (cookie-notice, ad-hoc-report) is no more than a hint: its part stays if neither has it,
   and is read as plain lines where a page without article and main element has no line outside parts (with-sidebar).
4. With fewer than two neighbours there is no alignment: parts go by their markup, and no other line is deleted, as a
   passage that two pages share can't be told from boilerplate.
"""

from __future__ import annotations

import html as entities
import re
import zlib
from collections.abc import Iterator, Sequence
from itertools import count
from typing import NamedTuple

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.functions.markup import BLOCK, VOID, attributes, implied_ends, matching_end, tokens
from ugcminer.llm.token_counts import slices
from ugcminer.plans.runtime import materialise, ship

CELL = 512  # at least 2
#: Zones of units: plain lines, protected lines, parts that markup names, parts with a hint in their class, id or role.
OPEN, CONTENT, NAMED, HINTED = range(4)
_HIDDEN = frozenset("head script style noscript template button select textarea iframe svg canvas object title".split())
_PARTS = frozenset("nav aside footer form dialog menu".split())
_MAIN = frozenset(("article", "main"))
#: Words of class, id or role outside articles for a menu, sidebar, notice, advert or readers' comments.
_MARKS = frozenset("ad ads advert adverts advertisement banner breadcrumb breadcrumbs comments consent cookie cookies disqus footer menu nav navbar navigation notice sidebar sponsored".split())
#: Whole classes or ids of readers' comments, also inside articles.
_COMMENTS = frozenset(("comments", "disqus_thread"))
_READERS = frozenset(("comments", "disqus"))
#: Cells of an alignment's table up to which its rows are kept; larger ones are halved.
TABLE = 1 << 22
_WORD = re.compile(r"[a-z]+")
_DIGITS = re.compile(r"[0-9]+")


class Part(NamedTuple):
    """A part of a page that markup sets apart."""

    number: int  # in page order
    zone: int
    place: bytes  # digest of the tags above it and its own tag, class, id and role without digits
    holds: bool  # may wrap the whole page, so the page's only article or main element in it is no piece of it


def page_units(html: str) -> list[tuple[list[str], int, bytes]]:
    """(lines, zone, place) of a page in order, nothing shown left out; white space inside a line is one space.

    A plain line is a unit with no place. Lines of one part that follow each other are a unit.
    """
    tags: list[str] = []
    states: list[tuple[bool, bool, bool, Part | None, int]] = []  # (hidden, protected, in an article, part, part around the protection) of each open element
    lines: list[tuple[str, bool, Part | None, int]] = []
    text: list[str] = []
    held: tuple[bool, Part | None, int] = (False, None, 0)
    n_parts = 0
    has_main = False

    def state() -> tuple[bool, bool, bool, Part | None, int]:
        return states[-1] if states else (False, False, False, None, 0)

    def flush() -> None:
        if text:
            if line := " ".join("".join(text).split()):
                lines.append((line, *held))
            text.clear()

    for kind, what, more in tokens(html):
        if kind == "text":
            hidden, main, _, part, around = state()
            if not hidden:
                if not text:
                    held = (main, part, around)
                text.append(entities.unescape(what) if "&" in what else what)
        elif kind == "open":
            n = implied_ends(what, tags)
            if what == "br":
                text.append(" ")
            elif what in BLOCK:
                flush()
            del tags[len(tags) - n :], states[len(states) - n :]
            if what in VOID:
                continue
            hidden, main, article, part, around = state()
            if not hidden:
                names: list[str] = []
                role = ""
                if more and more.strip("/ "):
                    for k, v in attributes(more):
                        if k in ("class", "id", "role"):
                            names.append(v.lower())
                            role = v.strip().lower() if k == "role" else role
                exact, words = set(), set()
                if names and what not in ("html", "body", "article", "main"):
                    exact = (_COMMENTS if main else _MARKS).intersection(t for v in names for t in v.split())
                    words = set() if main else _MARKS.intersection(w for v in names for w in _WORD.findall(v))
                named = bool(what in _PARTS or (what == "header" and not main) or (what == "article" and article) or exact or words & _READERS)
                hidden = what in _HIDDEN
                if hidden:
                    flush()
                elif (named or words) and (part is None or (named and part.holds)):
                    flush()
                    n_parts += 1
                    holds = not named or (what == "form" and not exact and not words & _READERS)
                    path = "\n".join((*tags, _DIGITS.sub("", " ".join((what, *names)))))
                    part = Part(n_parts, NAMED if named else HINTED, xxhash.xxh64_digest(f"\n{path}"), holds)  # no line has a line feed
                if what in _MAIN or role == "main":
                    around = part.number if part and part.holds and not main else around
                    main = has_main = True
            tags.append(what)
            states.append((hidden, main, article or what == "article", part, around))
        else:
            n = matching_end(what, tags)
            if n:
                if what in BLOCK or state()[0] or state()[3] is not (states[-n - 1][3] if n < len(states) else None):
                    flush()
                del tags[len(tags) - n :], states[len(states) - n :]
    flush()
    enclosed = not any(main and part is None for _, main, part, _ in lines)  # no protected line is outside parts
    wrapped = not has_main and not any(part is None for _, _, part, _ in lines)
    units: list[tuple[list[str], int, bytes]] = []
    last = 0
    for line, main, part, around in lines:
        if part is None or (enclosed and part.number == around) or (wrapped and part.zone == HINTED):
            units.append(([line], CONTENT if main else OPEN, b""))
            last = 0
        elif part.number == last:
            units[-1][0].append(line)
        else:
            units.append(([line], part.zone, part.place))
            last = part.number
    return units


def _rows(x: Sequence, y: Sequence, keep: bool) -> list[int]:
    """Bit rows of the table of a longest common subsequence; bit j - 1 is 0 where y[:j] has one more than y[:j - 1]."""
    where: dict = {}
    for j, v in enumerate(y):
        where[v] = where.get(v, 0) | 1 << j
    full = (1 << len(y)) - 1
    row, rows = full, [full]
    for v in x:
        u = row & where.get(v, 0)
        row = ((row + u) | (row - u)) & full
        if keep:
            rows.append(row)
    return rows if keep else [row]


def _lengths(row: int, n: int) -> list[int]:
    """Length of the subsequence with each prefix of y."""
    out = [0]
    for bit in reversed(f"{row:0{n}b}" if n else ""):
        out.append(out[-1] + (bit == "0"))
    return out


def _align(x: Sequence, y: Sequence, i0: int, j0: int) -> list[tuple[int, int]]:
    if not x or not y:
        return []
    if len(x) == 1:
        return [(i0, j0 + y.index(x[0]))] if x[0] in y else []
    if len(x) * len(y) > TABLE:
        half = len(x) // 2
        first = _lengths(_rows(x[:half], y, False)[0], len(y))
        last = _lengths(_rows(x[half:][::-1], y[::-1], False)[0], len(y))
        cut = max(range(len(y) + 1), key=lambda j: first[j] + last[len(y) - j])
        return _align(x[:half], y[:cut], i0, j0) + _align(x[half:], y[cut:], i0 + half, j0 + cut)
    rows = _rows(x, y, True)
    i, j, found = len(x), len(y), []
    while i and j:
        if rows[i] >> (j - 1) & 1:
            j -= 1
        elif not rows[i - 1] >> (j - 1) & 1:
            i -= 1
        else:
            i, j = i - 1, j - 1
            found.append((i0 + i, j0 + j))
    return found[::-1]


def common(a: Sequence, b: Sequence) -> list[tuple[int, int]]:
    """Index pairs of a longest common subsequence; equal ends are cut off first, long middles are halved."""
    a, b = list(a), list(b)
    lead = 0
    while lead < min(len(a), len(b)) and a[lead] == b[lead]:
        lead += 1
    tail = 0
    while tail < min(len(a), len(b)) - lead and a[-1 - tail] == b[-1 - tail]:
        tail += 1
    n = len(a) - tail, len(b) - tail
    return [(k, k) for k in range(lead)] + _align(a[lead : n[0]], b[lead : n[1]], lead, lead) + [(n[0] + k, n[1] + k) for k in range(tail)]


def parsed(pages: DataFrame, keep: Sequence[str], url: str, html: str) -> DataFrame:
    """__keep, __id, __url, __fold (hash of the lines outside parts), __codes (hashes of the units that are aligned), __zones and __lines of each page.

    __lines is the compressed text of the units that may stay: units end in a line feed, lines inside one in a carriage
    return, neither of which a line can hold.
    """
    ship(pages.sparkSession)
    src = pages.select(F.struct(*(F.col(f"`{c}`") for c in keep)).alias("__keep"), F.monotonically_increasing_id().alias("__id"), F.col(url).alias("__url"), F.coalesce(F.col(html), F.lit("")).alias("__html"))
    out = T.StructType([f for f in src.schema if f.name != "__html"]).add("__fold", T.LongType()).add("__codes", T.ArrayType(T.LongType())).add("__zones", T.StringType()).add("__lines", T.BinaryType())

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "__html", 8 << 20):
                folds, codes, zones, lines = [], [], [], []
                for h in b.column("__html"):
                    units = page_units(h.as_py())
                    found = [place or xxhash.xxh64_digest(own[0]) for own, _, place in units]
                    plain = xxhash.xxh64_digest(b"".join(c for c, u in zip(found, units, strict=True) if not u[2]))
                    folds.append(int.from_bytes(plain, "big", signed=True))
                    codes.append([int.from_bytes(c, "big", signed=True) for c, u in zip(found, units, strict=True) if u[1] != CONTENT])
                    zones.append("".join(str(zone) for _, zone, _ in units))
                    lines.append(zlib.compress("".join("\r".join(own) + "\n" for own, zone, _ in units if zone != NAMED).encode()))
                names = [n for n in b.schema.names if n != "__html"]
                more = [pa.array(folds, pa.int64()), pa.array(codes, pa.list_(pa.int64())), pa.array(zones, pa.string()), pa.array(lines, pa.binary())]
                yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), *more], out.names)

    return src.mapInArrow(kernel, out)


def address(url: Column) -> tuple[Column, Column, Column]:
    """Host, directory and last part of the path of a URL; empty where there is none."""
    u = F.coalesce(url, F.lit(""))
    host = F.lower(F.regexp_extract(u, "^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1))
    path = F.regexp_replace(F.regexp_replace(F.regexp_replace(u, "^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*", ""), "[?#].*$", ""), "/+$", "")
    return host, F.regexp_extract(path, "^(.*/)", 1), F.regexp_extract(path, "([^/]*)$", 1)


def ranked(df: DataFrame, order: Sequence[str], tag: str = "query") -> DataFrame:
    """``df`` with ``__rank``, from 0 in ``order`` (a total one): range partitions, each sorted, and the counts before each."""
    placed = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__at", F.monotonically_increasing_id())
    placed = materialise(placed, tag).withColumn("__part", F.shiftright("__at", 33))
    sizes = sorted((r["__part"], r["n"]) for r in placed.groupBy("__part").agg(F.count(F.lit(1)).alias("n")).collect())  # a row a partition
    before, sums = 0, []
    for part, n in sizes:
        sums.append((part, before))
        before += n
    start = df.sparkSession.createDataFrame(sums, "__p long, __before long")
    j = placed.join(F.broadcast(start), F.col("__part") == F.col("__p"))
    return j.withColumn("__rank", F.col("__before") + F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))).drop("__at", "__part", "__p", "__before")


def neighbours(stored: DataFrame, tag: str = "query") -> DataFrame:
    """(__id, __mates): ids of the two nearest pages of the host with other lines and another address; hosts with fewer drop out.

    Nearest is in path order: the page before and the page after, else the second before or after.
    """
    host, folder, leaf = address(F.col("__url"))
    every = stored.select("__id", host.alias("h"), folder.alias("d"), leaf.alias("s"), F.col("__fold").alias("k"))
    texts = every.groupBy("h", "k").agg(F.min(F.struct("d", "s", "__id")).alias("r")).select("h", "k", "r.d", "r.s", "r.__id")
    a = ranked(texts.groupBy("h", "d", "s").agg(F.min("__id").alias("__id")), ("h", "d", "s"), tag)
    at = F.col("__rank")
    cells = F.array_distinct(F.transform(F.array(F.lit(-2), F.lit(0), F.lit(2)), lambda k: F.floor((at + k) / CELL)))
    order = Window.partitionBy("c").orderBy("__rank")
    near = [(F.lag if k < 0 else F.lead)(F.struct("h", "__id"), abs(k)).over(order) for k in (-1, 1, -2, 2)]
    m = a.withColumn("c", F.explode(cells)).select("h", "d", "s", "__rank", "c", F.array(*near).alias("m")).filter(F.col("c") == F.floor(at / CELL))
    mates = F.slice(F.transform(F.filter("m", lambda x: x["h"] == F.col("h")), lambda x: x["__id"]), 1, 2)
    by_text = texts.select("h", "k", "d", "s").join(m.select("h", "d", "s", mates.alias("__mates")).filter(F.size("__mates") == 2), ["h", "d", "s"])
    return every.select("__id", "h", "k").join(by_text.select("h", "k", "__mates"), ["h", "k"]).select("__id", "__mates")


def main_text(pages: DataFrame, keep: Sequence[str] = ("page_id", "url"), url: str = "url", html: str = "html", tag: str = "query") -> DataFrame:
    """``keep``, text and n_chars (code points) of each page: its content lines, joined by an empty line.

    n_template counts the lines and parts that were deleted because both neighbours share them, n_marked the parts that
    markup settled. Null and empty html give an empty text; a null URL is a host of its own; repeated rows are pages of
    their own, but never neighbours of each other; an empty table gives an empty result; columns beside those named are
    not read.
    """
    stored = materialise(parsed(pages, keep, url, html), tag)
    codes = stored.select(F.col("__id").alias("__m"), F.col("__codes").alias("__other"))
    pairs = neighbours(stored, tag=tag).select(F.col("__id").alias("__r"), F.explode("__mates").alias("__mate"))
    pairs = pairs.join(codes, F.col("__mate") == F.col("__m")).groupBy("__r").agg(F.collect_list("__other").alias("__others"))
    texts = differenced(stored.join(pairs, F.col("__id") == F.col("__r"), "left").select("__keep", "__lines", "__zones", "__codes", "__others"))
    return texts.select(*(F.col(f"__keep.`{c}`").alias(c) for c in keep), F.col("__text").alias("text"), F.length("__text").cast("long").alias("n_chars"), F.col("__template").alias("n_template"), F.col("__marked").alias("n_marked"))


def decided(zones: Sequence[int], codes: Sequence[int], others: Sequence[Sequence[int]]) -> tuple[list[bool], int, int]:
    """Which units stay, and how many went as template and by their markup; ``others`` are the neighbours' codes, if any."""
    hits = [{i for i, _ in common(codes, other)} for other in others]
    both = set.intersection(*hits) if hits else set()
    some = set.union(*hits) if hits else set()
    stays, template, marked = [], 0, 0
    place = count()
    for zone in zones:
        i = next(place) if zone != CONTENT else -1
        if i in both:
            template += 1
            stays.append(False)
        elif zone == NAMED or (zone == HINTED and (i in some or not hits)):
            marked += 1
            stays.append(False)
        else:
            stays.append(True)
    return stays, template, marked


def differenced(rows: DataFrame) -> DataFrame:
    """``__keep``, ``__text``, ``__template`` and ``__marked`` of pages, each aligned with its ``__others``."""
    out = T.StructType([rows.schema["__keep"]]).add("__text", T.StringType()).add("__template", T.LongType()).add("__marked", T.LongType())

    def batch(keep: pa.Array, done: list[tuple[str, int, int]]) -> pa.RecordBatch:
        texts, template, marked = zip(*done, strict=True)
        return pa.RecordBatch.from_arrays([keep, pa.array(texts, pa.string()), pa.array(template, pa.int64()), pa.array(marked, pa.int64())], out.names)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            start, held, done = 0, 0, []
            for i, row in enumerate(zip(*(b.column(n) for n in ("__lines", "__zones", "__codes", "__others")), strict=True)):
                packed, zones, codes, others = (v.as_py() for v in row)
                zone = [int(z) for z in zones]
                stays, template, marked = decided(zone, codes, others or ())
                lines = iter(zlib.decompress(packed).decode().split("\n"))
                own = [(next(lines), s) for z, s in zip(zone, stays, strict=True) if z != NAMED]
                done.append(("\n\n".join(t.replace("\r", "\n\n") for t, s in own if s), template, marked))
                held += len(done[-1][0])
                if held > 4 << 20:
                    yield batch(b.column("__keep").slice(start, len(done)), done)
                    start, held, done = i + 1, 0, []
            if done:
                yield batch(b.column("__keep").slice(start), done)

    return rows.mapInArrow(kernel, out)
