"""Page-local kernels of the record extractors that the main method is compared with."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Sequence

import numpy as np

from ugcminer.functions.tree import Section, Tree, lowest_common, path_codes, structure_ids


def tree_match(t: Tree, kids: list[list[int]], a: int, b: int, memo: dict[tuple[int, int], int]) -> int:
    """Nodes in the largest order-preserving matching of two subtrees with equal tags; no recursion."""
    stack = [(a, b, False)]
    while stack:
        x, y, ready = stack.pop()
        if (x, y) in memo:
            continue
        if t.tag[x] != t.tag[y]:
            memo[x, y] = 0
            continue
        if not ready:
            stack.append((x, y, True))
            stack += [(u, v, False) for u in kids[x] for v in kids[y] if (u, v) not in memo]
            continue
        row = [0] * (len(kids[y]) + 1)
        for u in kids[x]:
            new = [0]
            for k, v in enumerate(kids[y]):
                new.append(max(new[k], row[k + 1], row[k] + memo[u, v]))
            row = new
        memo[x, y] = row[-1] + 1
    return memo[a, b]


def subtree_alignment(t: Tree, max_combo: int = 2, tau: float = 0.8, min_records: int = 3) -> list[Section]:
    """Runs of adjacent siblings (or groups of up to ``max_combo`` of them) that align pairwise to at least ``tau``."""
    kids, out, memo = t.children(), [], {}
    for parent, own in enumerate(kids):
        taken: set[int] = set()
        for combo in range(1, max_combo + 1):
            k = 0
            while k + 2 * combo <= len(own):
                end, run = k + combo, 1
                while end + combo <= len(own):
                    left, right = own[end - combo : end], own[end : end + combo]
                    if any(t.tag[x] != t.tag[y] for x, y in zip(left, right, strict=True)):
                        break
                    same = sum(tree_match(t, kids, x, y, memo) for x, y in zip(left, right, strict=True))
                    if 2 * same / sum(t.size[x] for x in (*left, *right)) < tau:
                        break
                    end, run = end + combo, run + 1
                starts = own[k:end:combo]
                if run >= min_records and not taken.intersection(own[k:end]) and (combo == 1 or t.size[starts[0]] > 1):
                    out.append(Section(parent, list(starts), run, t.size[starts[0]]))
                    taken.update(own[k:end])
                k = end if run > 1 else k + 1
    return sorted(out, key=lambda s: (-sum(t.size[r] for r in s.records), s.root))


def path_signal(t: Tree, min_records: int = 4, spread: float = 0.35) -> list[Section]:
    """Periodic regions of the tag-path signal.

    The autocorrelation of each path's indicator signal (by FFT) gives its period; positions whose gaps stay within
    ``spread`` of it form a region. Of paths that cover the same region the outermost one marks the records.
    """
    codes = np.array(path_codes(t), np.int64)
    if not len(codes):
        return []
    order = np.argsort(codes, kind="stable")
    edges = np.flatnonzero(np.r_[True, np.diff(codes[order]) != 0, True])
    found: list[Section] = []
    for lo, hi in zip(edges, edges[1:], strict=False):
        at = order[lo:hi]
        if len(at) < min_records:
            continue
        signal = np.zeros(len(codes))
        signal[at] = 1
        power = np.fft.rfft(signal - signal.mean(), 2 * len(signal))
        auto = np.fft.irfft(power * power.conj())[: len(signal)]
        gaps = np.diff(at)
        most = int(gaps.max())
        period = int(np.argmax(auto[1 : most + 1]) + 1)
        near = np.abs(gaps - period) <= max(1, spread * period)
        k = 0
        while k < len(near):
            if near[k]:
                end = k
                while end < len(near) and near[end]:
                    end += 1
                if end - k + 1 >= min_records:
                    rec = at[k : end + 1].tolist()
                    found.append(Section(lowest_common(t, rec), rec, len(rec), period))
                k = end
            k += 1
    found.sort(key=lambda s: (t.depth[s.records[0]], s.records[0]))
    kept: list[Section] = []
    for s in found:
        if not any(k.records[0] <= s.records[0] and s.records[-1] < k.records[-1] + t.size[k.records[-1]] and len(k.records) >= len(s.records) for k in kept):
            kept.append(s)
    return kept


def path_program(t: Tree, min_records: int = 3, best: int | None = None) -> list[Section]:
    """Stand-in for a synthesised extraction program: one path of tags and attribute names, ranked by coverage and regularity.

    All paths yield sections, the best first (``best`` keeps only so many); it is not comparable with the accuracy of the closed service that it stands for.
    """
    seen: dict[tuple, int] = {}
    path: list[int] = []
    where: dict[int, list[int]] = defaultdict(list)
    for i in range(len(t)):
        key = (path[t.parent[i]] if t.parent[i] >= 0 else -1, t.signature(i))
        path.append(seen.setdefault(key, len(seen)))
        where[path[i]].append(i)
    scored = []
    for at in where.values():
        if len(at) < min_records:
            continue
        sizes = np.array([t.size[i] for i in at], float)
        if sizes.mean() < 3:
            continue
        covered = sizes.sum() / len(t)
        parents = len({t.parent[i] for i in at})
        regular = 1 / (1 + sizes.std() / sizes.mean())
        scored.append((covered * regular * np.log1p(len(at)) / parents**0.5, at))
    scored.sort(key=lambda x: (-x[0], x[1][0]))
    return [Section(lowest_common(t, at), at, len(at), t.size[at[0]]) for _, at in scored[:best]]


def sibling_groups(t: Tree, ids: Sequence[int] | None = None, min_records: int = 3) -> list[Section]:
    """Siblings with wholly equal structure."""
    ids = structure_ids(t) if ids is None else ids
    where: dict[tuple[int, int], list[int]] = defaultdict(list)
    for i, p in enumerate(t.parent):
        where[p, ids[i]].append(i)
    found = [Section(p, at, len(at), t.size[at[0]]) for (p, _), at in where.items() if len(at) >= min_records and p >= 0]
    return sorted(found, key=lambda s: (-s.freq * s.size, s.records[0]))
