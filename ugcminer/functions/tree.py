"""Page-local kernels: element tree, structure and path codes, pattern mining, record reconstruction.

Everything here works on one page in memory, in linear or near-linear time, without recursion. Node numbers are preorder
positions from 0; the subtree of node i is the interval [i, i + size[i]).
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter, defaultdict
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
import xxhash

from ugcminer.functions.markup import VOID, attributes, implied_ends, matching_end, tokens

DATE = re.compile(r"\b(?:\d{4}-\d{2}-\d{2}|\d{1,2}[./]\d{1,2}[./]\d{2,4}|\d{1,2}:\d{2}|\d+\s*(?:seconds?|minutes?|min|hours?|days?|weeks?|months?|years?)\s+ago)\b", re.I)


@dataclass
class Tree:
    tag: list[str] = field(default_factory=list)
    attrs: list[list[tuple[str, str]]] = field(default_factory=list)
    parent: list[int] = field(default_factory=list)
    depth: list[int] = field(default_factory=list)
    size: list[int] = field(default_factory=list)
    text: list[str] = field(default_factory=list)
    truncated: bool = False

    def __len__(self) -> int:
        return len(self.tag)

    def signature(self, i: int) -> tuple:
        return self.tag[i], tuple(k for k, _ in self.attrs[i])

    def children(self) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in self.tag]
        for i, p in enumerate(self.parent):
            if p >= 0:
                out[p].append(i)
        return out

    def span_text(self, i: int) -> str:
        return " ".join(t for t in self.text[i : i + self.size[i]] if t)


def parse(html: str | None, max_nodes: int | None = None) -> Tree:
    """The element tree of a page. Unclosed, stray and void tags are repaired; past ``max_nodes`` it is flagged as cut."""
    t = Tree()
    open_: list[int] = []
    names: list[str] = []

    def close(n: int) -> None:
        for i in open_[len(open_) - n :]:
            t.size[i] = len(t.tag) - i
        del open_[len(open_) - n :], names[len(names) - n :]

    for kind, what, more in tokens(html or ""):
        if kind == "text":
            if open_:
                text = " ".join((entities.unescape(what) if "&" in what else what).split())
                if text:
                    i = open_[-1]
                    t.text[i] = f"{t.text[i]} {text}" if t.text[i] else text
        elif kind == "open":
            if max_nodes is not None and len(t.tag) >= max_nodes:
                t.truncated = True
                break
            close(implied_ends(what, names))
            t.tag.append(what)
            t.attrs.append(attributes(more))
            t.parent.append(open_[-1] if open_ else -1)
            t.depth.append(len(open_))
            t.size.append(1)
            t.text.append("")
            if what not in VOID and not (more.endswith("/") and what in ("svg", "path")):
                open_.append(len(t.tag) - 1)
                names.append(what)
        else:
            close(matching_end(what, names))
    close(len(open_))
    return t


def tree_of(nodes: Sequence[tuple[int, str, Sequence[str]]]) -> Tree:
    """A tree from (depth, tag, attribute names) in preorder."""
    t = Tree()
    path: list[int] = []
    for depth, tag, names in nodes:
        del path[depth:]
        t.tag.append(tag)
        t.attrs.append([(n, "") for n in names])
        t.parent.append(path[-1] if path else -1)
        t.depth.append(depth)
        t.size.append(1)
        t.text.append("")
        path.append(len(t.tag) - 1)
    for i in range(len(t) - 1, 0, -1):
        if t.parent[i] >= 0:
            t.size[t.parent[i]] += t.size[i]
    return t


def structure_ids(t: Tree, attr_order: str = "source") -> list[int]:
    """Signed 64-bit id of each node's structure: tag, attribute names, structures of the children."""
    parts: list[list[bytes]] = [[] for _ in t.tag]
    out = [0] * len(t)
    for i in range(len(t) - 1, -1, -1):
        names = [k for k, _ in t.attrs[i]]
        own = f"{t.tag[i]}\x00{chr(1).join(sorted(names) if attr_order == 'sorted' else names)}\x02".encode()
        digest = xxhash.xxh64_digest(own + b"".join(reversed(parts[i])))
        out[i] = int.from_bytes(digest, "big", signed=True)
        if t.parent[i] >= 0:
            parts[t.parent[i]].append(digest)
        parts[i] = []
    return out


def structure_text(t: Tree, i: int = 0) -> str:
    """The structure of a subtree in canonical text."""
    parts: dict[int, list[str]] = defaultdict(list)
    for k in range(i + t.size[i] - 1, i - 1, -1):
        own = f"<{t.tag[k]}, [{', '.join(n for n, _ in t.attrs[k])}], [{', '.join(reversed(parts[k]))}]>"
        if k == i:
            return own
        parts[t.parent[k]].append(own)
    return ""


def local_codes(ids: Sequence[int], t: Tree) -> list[int]:
    """Small codes of structure ids, numbered in the order in which elements end."""
    order = sorted(range(len(t)), key=lambda i: (i + t.size[i], -i))
    seen: dict[int, int] = {}
    for i in order:
        seen.setdefault(ids[i], len(seen) + 1)
    return [seen[x] for x in ids]


def path_codes(t: Tree) -> list[int]:
    """Codes of tag paths, numbered by first occurrence from 1."""
    seen: dict[tuple[int, str], int] = {}
    out: list[int] = []
    for i, tag in enumerate(t.tag):
        key = (out[t.parent[i]] if t.parent[i] >= 0 else 0, tag)
        out.append(seen.setdefault(key, len(seen) + 1))
    return out


@dataclass(frozen=True)
class Pattern:
    freq: int
    size: int
    at: tuple[int, ...]  # first node of each occurrence


def ranked(patterns: list[Pattern]) -> list[Pattern]:
    return sorted(patterns, key=lambda p: (-p.freq, -p.size, p.at[0]))


def mine_subtrees(t: Tree, ids: Sequence[int], min_freq: int = 10, min_size: int = 10, closed: bool = True) -> list[Pattern]:
    """Frequent complete subtrees: a count by structure id. Closed: not always inside one larger equally frequent subtree."""
    where: dict[int, list[int]] = defaultdict(list)
    for i, x in enumerate(ids):
        if t.size[i] >= min_size:
            where[x].append(i)
    found = []
    for at in where.values():
        if len(at) < min_freq:
            continue
        up = {t.parent[i] for i in at}
        if closed and -1 not in up and len(up) == len(at) and len({ids[p] for p in up}) == 1 and len(where.get(ids[next(iter(up))], ())) == len(at):
            continue
        found.append(Pattern(len(at), t.size[at[0]], tuple(at)))
    return ranked(found)


def suffix_array(codes: Sequence[int]) -> tuple[np.ndarray, np.ndarray]:
    """Suffix array by prefix doubling, and the common prefix length of each suffix with the one before."""
    s = np.unique(np.asarray(codes, np.int64), return_inverse=True)[1]
    n, k = len(s), 1
    rank = s.astype(np.int64)
    order = np.argsort(rank, kind="stable")
    while n and k < n:
        second = np.full(n, -1)
        second[: n - k] = rank[k:]
        order = np.lexsort((second, rank))
        step = (np.diff(rank[order]) != 0) | (np.diff(second[order]) != 0)
        new = np.empty(n, np.int64)
        new[order] = np.r_[0, np.cumsum(step)]
        rank = new
        if rank.max() == n - 1:
            break
        k *= 2
    lcp, h, seq, place = np.zeros(n, np.int64), 0, s.tolist(), np.empty(n, np.int64)
    place[order] = np.arange(n)
    ol, pl = order.tolist(), place.tolist()
    for i in range(n):
        if pl[i]:
            j = ol[pl[i] - 1]
            while i + h < n and j + h < n and seq[i + h] == seq[j + h]:
                h += 1
            lcp[pl[i]] = h
            h = max(0, h - 1)
        else:
            h = 0
    return order, lcp


def mine_sequences(codes: Sequence[int], min_freq: int = 10, min_size: int = 10, overlap: str = "disjoint", closed: bool = True) -> list[Pattern]:
    """Frequent contiguous sequences: the inner nodes of a suffix tree, walked as intervals of the suffix array."""
    order, lcp = suffix_array(codes)
    n, stack, found = len(order), [], []
    for k in range(1, n + 1):
        h, left = (int(lcp[k]) if k < n else 0), k - 1
        while stack and stack[-1][0] > h:
            size, left = stack.pop()
            if size >= min_size and k - left >= min_freq:
                found.append((size, sorted(order[left:k].tolist())))
        if h and (not stack or stack[-1][0] < h):
            stack.append((h, left))
    out = []
    for size, at in found:
        if closed and at[0] > 0 and len({codes[i - 1] for i in at}) == 1:
            continue
        if overlap == "disjoint":
            kept, end = [], -1
            for i in at:
                if i >= end:
                    kept.append(i)
                    end = i + size
            at = kept
        if len(at) >= min_freq:
            out.append(Pattern(len(at), size, tuple(at)))
    return ranked(out)


def mine_sibling_runs(t: Tree, ids: Sequence[int], longest: int = 3, min_freq: int = 10, min_size: int = 10) -> list[Pattern]:
    """Frequent runs of 2 to ``longest`` adjacent siblings, counted without overlap."""
    where: dict[tuple, list[int]] = defaultdict(list)
    for kids in t.children():
        for m in range(2, longest + 1):
            last: dict[tuple, int] = {}
            for k in range(len(kids) - m + 1):
                key = tuple(ids[c] for c in kids[k : k + m])
                if last.get(key, -m) + m <= k:
                    last[key] = k
                    where[key].append(kids[k])
    width = lambda key, i: sum(t.size[c] for c in _run(t, i, len(key)))
    return ranked([Pattern(len(at), w, tuple(sorted(at))) for key, at in where.items() if len(at) >= min_freq and (w := width(key, at[0])) >= min_size])


def _run(t: Tree, i: int, m: int) -> list[int]:
    out = [i]
    while len(out) < m:
        out.append(out[-1] + t.size[out[-1]])
    return out


def lowest_common(t: Tree, nodes: Sequence[int]) -> int:
    """Lowest element that holds all nodes (itself one of them at most)."""
    lo, hi = min(nodes), max(nodes)
    while lo >= 0 and not (lo <= hi < lo + t.size[lo]):
        lo = t.parent[lo]
    return lo


@dataclass
class Section:
    root: int
    records: list[int]
    freq: int
    size: int
    path: list[tuple] = field(default_factory=list)


def reconstruct(t: Tree, group: Sequence[int], stop: str = "lca", min_freq: int = 10) -> Section | None:
    """Climb from equal subtrees to record containers, all in step.

    In each round the largest class of equal parents (tag, attribute names) survives; a tie goes to the earlier node.
    ``stop`` names what ends the climb: ``lca`` at the survivors' common ancestor, ``merge`` before two would meet,
    ``uniform`` before they would meet in unequal numbers or too few would be left, ``best`` takes of those the result
    with the most records (lca before merge before uniform). A round that leaves fewer than ``min_freq`` doesn't count.
    """
    if stop == "best":
        tries = [s for r in ("lca", "merge", "uniform") if (s := reconstruct(t, group, r, min_freq))]
        return max(tries, key=lambda s: len(s.records)) if tries else None
    now = sorted(set(group))
    if len(now) < max(2, min_freq):
        return None
    path: list[tuple] = []
    while True:
        classes: dict[tuple, list[int]] = defaultdict(list)
        for i in now:
            if t.parent[i] >= 0:
                classes[t.signature(t.parent[i])].append(i)
        if not classes:
            break
        sig, stay = max(classes.items(), key=lambda kv: (len(kv[1]), -kv[1][0]))
        if len(stay) < max(2, min_freq):
            break
        up = [t.parent[i] for i in stay]
        top = lowest_common(t, stay)
        if stop == "lca" and (top in up or top < 0):
            break
        merged = Counter(up)
        if stop == "merge" and len(merged) < len(up):
            now = stay if len(stay) == len(now) else now
            break
        if stop == "uniform" and len(merged) < len(up) and (len(set(merged.values())) > 1 or len(merged) < max(2, min_freq)):
            break
        now, path = sorted(merged), [*path, sig]
    root = lowest_common(t, now)
    if root in now:
        root = t.parent[root] if t.parent[root] >= 0 else root
    return Section(root, now, 0, 0, path)


def sections(t: Tree, patterns: Sequence[Pattern], stop: str = "lca", min_freq: int = 10, split: bool = True) -> list[Section]:
    """A section for each pattern, in rank order; equal sets of records are one section.

    With ``split``, occurrences that only the page's body (or less) holds together are first parted by the subtree of the
    body in which they lie, if at least two parts are frequent enough by themselves.
    """
    out: list[Section] = []
    seen: set[tuple[int, ...]] = set()
    for p in patterns:
        groups = [list(p.at)]
        top = lowest_common(t, p.at)
        if split and (top < 0 or t.tag[top] in ("body", "html")):
            parts: dict[int, list[int]] = defaultdict(list)
            for i in p.at:
                k = i
                while t.parent[k] != top and t.parent[k] >= 0:
                    k = t.parent[k]
                parts[k].append(i)
            big = [g for g in parts.values() if len(g) >= max(2, min_freq)]
            groups = big if len(big) >= 2 or (big and len(big) < len(parts) and not all(len(g) == 1 for g in parts.values())) else groups
        for g in groups:
            s = reconstruct(t, g, stop, min_freq)
            if s is None or len(s.records) < 2 or tuple(s.records) in seen:
                continue
            seen.add(tuple(s.records))
            s.freq, s.size = p.freq, p.size
            out.append(s)
    return out


def nesting(t: Tree, records: Sequence[int]) -> list[int]:
    """For each record (in preorder), the index of the nearest record around it, or -1."""
    out: list[int] = []
    stack: list[int] = []
    for k, i in enumerate(records):
        while stack and not records[stack[-1]] <= i < records[stack[-1]] + t.size[records[stack[-1]]]:
            stack.pop()
        out.append(stack[-1] if stack else -1)
        stack.append(k)
    return out


def own_texts(t: Tree, records: Sequence[int]) -> list[str]:
    """Text of each record without the records nested in it."""
    out = []
    for k, i in enumerate(records):
        skip, parts, j = k + 1, [], i
        while j < i + t.size[i]:
            while skip < len(records) and records[skip] < j:
                skip += 1
            if skip < len(records) and records[skip] == j:
                j += t.size[j]
                continue
            if t.text[j]:
                parts.append(t.text[j])
            j += 1
        out.append(" ".join(parts))
    return out


def attribute_text(t: Tree, root: int) -> str:
    """Attribute values of a section, its root included."""
    return " ".join(v for i in range(root, root + t.size[root]) for _, v in t.attrs[i] if v)


def source_terms(t: Tree, root: int) -> str:
    """Tags, attribute names and values, and text of a section: the words of its HTML source."""
    out = []
    for i in range(root, root + t.size[root]):
        out.append(t.tag[i])
        out += [f"{k} {v}" for k, v in t.attrs[i]]
        if t.text[i]:
            out.append(t.text[i])
    return " ".join(out)


#: Names of the block features, in order. The first two are the ones that the method's description names.
BLOCK_FEATURES = ("link_ratio", "date_ratio", "text_length", "text_per_tag", "link_text_ratio", "image_ratio", "item_ratio", "paragraph_ratio", "control_ratio", "mean_depth", "max_depth", "digit_ratio", "punctuation_ratio", "mean_record_length")


def block_features(t: Tree, root: int, records: Sequence[int]) -> list[float]:
    span = range(root, root + t.size[root])
    n = len(span)
    tags = Counter(t.tag[i] for i in span)
    text = t.span_text(root)
    chars = max(1, len(text))
    per_record = [t.span_text(i) for i in records] or [""]
    dated = sum(bool(DATE.search(x)) for x in per_record)
    depth = [t.depth[i] - t.depth[root] for i in span]
    linked = sum(len(t.span_text(i)) for i in span if t.tag[i] == "a")
    return [
        tags["a"] / n, dated / len(per_record), float(np.log1p(len(text))), len(text) / n, linked / chars, tags["img"] / n, tags["li"] / n, tags["p"] / n, (tags["button"] + tags["input"] + tags["textarea"]) / n,
        sum(depth) / n, float(max(depth)), sum(c.isdigit() for c in text) / chars, sum(not c.isalnum() and not c.isspace() for c in text) / chars, float(np.log1p(sum(map(len, per_record)) / len(per_record))),
    ]
