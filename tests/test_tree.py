"""Page kernels: parsing, structure, mining, reconstruction. Worked example, brute force, properties."""

import re
from collections import Counter

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from ugcminer.functions import rivals, tree
from ugcminer.sources.fixtures import worked_example

SHAPE = st.recursive(st.just([]), lambda kids: st.lists(kids, max_size=4), max_leaves=30)


def build(shape, tags="abc", depth=0, out=None, seed=0):
    out = [] if out is None else out
    out.append((depth, tags[(depth + len(shape) + seed) % len(tags)], ("class",) if len(shape) % 2 else ()))
    for k, kid in enumerate(shape):
        build(kid, tags, depth + 1, out, k)
    return out


def test_worked_example():
    t = tree.tree_of(worked_example())
    ids = tree.structure_ids(t)
    codes = tree.local_codes(ids, t)
    assert len(t) == 46 and codes[3:6] == [3, 2, 1]
    assert tree.structure_text(t, 3) == "<div, [class], [<button, [], [<img, [src], []>]>]>"
    assert [i + 1 for i in tree.mine_sequences(codes, 5, 3)[0].at] == [4, 12, 20, 30, 38, 44]
    s = tree.sections(t, tree.mine_subtrees(t, ids, 5, 3), "lca", 5)[0]
    assert [r + 1 for r in s.records] == [2, 10, 18, 28, 36] and s.root == 0
    assert tree.nesting(t, s.records) == [-1, -1, -1, -1, 3]
    paths = tree.path_codes(t)
    assert paths[3] == paths[11] != paths[37]  # the nested avatar has another tag path


def item(depth, inner=()):
    return [(depth, "li", ("class",)), (depth + 1, "div", ("class",)), (depth + 2, "b", ("id",)), *inner]


def grown(rows, min_freq=3, min_size=1, stop="lca"):
    t = tree.tree_of(rows)
    ids = tree.structure_ids(t)
    avatars = [i for i in range(len(t)) if t.tag[i] == "b"]
    s = tree.reconstruct(t, avatars, stop, min_freq)
    return t, s


@pytest.mark.parametrize("stop", ["lca", "merge", "uniform", "best"])
def test_stop_rules_on_flat_and_nested(stop):
    flat = [(0, "ul", ()), *sum((item(1) for _ in range(5)), [])]
    t, s = grown(flat, stop=stop)
    assert [t.tag[r] for r in s.records] == ["li"] * 5 and s.root == 0
    reply = [(0, "ul", ())] + sum((item(1, [(2, "ul", ()), *item(3)]) for _ in range(4)), [])
    t, s = grown(reply, stop=stop)
    assert len(s.records) == 8 and {t.tag[r] for r in s.records} == {"li"}


def test_stop_rules_differ_as_documented():
    inner = sum((item(3) for _ in range(4)), [])
    one_root = [(0, "ul", ()), *item(1, [(2, "ul", ()), *inner])]
    counts = {stop: len(grown(one_root, stop=stop)[1].records) for stop in ("merge", "uniform")}
    assert counts == {"merge": 5, "uniform": 5}
    double = [(0, "ul", ())] + sum(([(1, "li", ("class",)), (2, "p", ()), (3, "b", ()), (2, "p", ()), (3, "b", ())] for _ in range(4)), [])
    for stop, good in (("lca", True), ("merge", False), ("uniform", True)):
        t, s = grown(double, stop=stop)
        assert ([t.tag[r] for r in s.records] == ["li"] * 4) is good
    regions = [(0, "body", ())] + sum(([(1, "ul", ("class",))] + sum((item(2) for _ in range(4)), []) for _ in range(2)), [])
    t = tree.tree_of(regions)
    ids = tree.structure_ids(t)
    p = [p for p in tree.mine_subtrees(t, ids, 4, 1) if t.tag[p.at[0]] == "li"]
    found = tree.sections(t, p, "lca", 4, split=True)
    assert sorted(len(s.records) for s in found) == [4, 4] and all(t.tag[r] == "li" for s in found for r in s.records)


@settings(max_examples=60, deadline=None)
@given(SHAPE, SHAPE)
def test_structure_ids_match_canonical_text(a, b):
    t = tree.tree_of([(0, "root", ())] + [(d + 1, *r) for d, *r in build(a)] + [(d + 1, *r) for d, *r in build(b)])
    ids = tree.structure_ids(t)
    texts = [tree.structure_text(t, i) for i in range(len(t))]
    for i in range(len(t)):
        for j in range(i):
            assert (ids[i] == ids[j]) == (texts[i] == texts[j])
            if ids[i] == ids[j]:  # equal structures have equal size and never nest
                assert t.size[i] == t.size[j] and not (j < i < j + t.size[j])


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 2), max_size=40), st.integers(2, 4), st.integers(1, 4))
def test_sequence_mining_against_brute_force(codes, freq, size):
    n, count = len(codes), Counter()
    for i in range(n):
        for j in range(i + size, n + 1):
            count[tuple(codes[i:j])] += 1
    want = {p: c for p, c in count.items() if c >= freq}
    closed = {p: c for p, c in want.items() if not any(count.get((*p, x)) == c or count.get((x, *p)) == c for x in range(3))}
    found = {tuple(codes[p.at[0] : p.at[0] + p.size]): p.freq for p in tree.mine_sequences(codes, freq, size, "raw")}
    assert all(want[p] == c for p, c in found.items())
    assert {p: c for p, c in closed.items() if p in found} == closed
    for p in tree.mine_sequences(codes, freq, size, "disjoint"):
        assert all(b - a >= p.size for a, b in zip(p.at, p.at[1:], strict=False))


@settings(max_examples=60, deadline=None)
@given(SHAPE)
def test_subtree_mining_against_brute_force(shape):
    t = tree.tree_of(build(shape))
    texts = [tree.structure_text(t, i) for i in range(len(t))]
    got = tree.mine_subtrees(t, tree.structure_ids(t), 2, 2, closed=False)
    want = {x: [i for i, y in enumerate(texts) if x == y] for x in set(texts)}
    assert sorted(tuple(p.at) for p in got) == sorted(tuple(v) for x, v in want.items() if len(v) >= 2 and t.size[v[0]] >= 2)


def test_malformed_pages():
    assert len(tree.parse(None)) == len(tree.parse("")) == len(tree.parse("just text")) == 0
    t = tree.parse('<DIV CLASS=x id=a id=b><p>one<p>two<br><b>bold<ul><li>x<li>y</ul><script>var t="</p>";</script><!-- <p> --></nope></div>tail')
    assert t.tag == ["div", "p", "p", "br", "b", "ul", "li", "li", "script"] and t.attrs[0] == [("class", "x"), ("id", "a")]
    assert t.parent[1] == t.parent[2] == 0 and t.text[6:8] == ["x", "y"]
    flat = tree.parse("<ul>" + "<li>x</li>" * 50_000 + "</ul>")
    assert len(flat) == 50_001 and flat.size[0] == 50_001
    deep = tree.parse("<div>" * 3000)
    assert len(deep) == 3000 and deep.depth[-1] == 2999 and len(tree.structure_text(deep)) > 3000
    cut = tree.parse("<p>" * 10, max_nodes=4)
    assert cut.truncated and len(cut) == 4
    assert tree.parse("<p>a &amp; b &lt;c&gt; é</p>").text == ["a & b <c> é"]


def test_values_do_not_matter_and_a_reply_adds_a_record():
    page = "<body><ul>" + "".join(f'<li class="c{k}"><div class="h"><a href="{k}"><img src="{k}"></a></div><p>{"x" * k}</p></li>' for k in range(5)) + "</ul></body>"
    other = re.sub(r'"[^"]*"', '"q"', page)
    find = lambda h: [s.records for s in (lambda t: tree.sections(t, tree.mine_subtrees(t, tree.structure_ids(t), 4, 3), "lca", 4))(tree.parse(h))]
    assert find(page) == find(other) and len(find(page)[0]) == 5
    reply = page.replace("</p></li>", '</p><ul><li class="r"><div class="h"><a href="r"><img src="r"></a></div><p>r</p></li></ul></li>', 1)
    assert len(find(reply)[0]) == 6


def test_own_text_leaves_replies_out():
    t = tree.parse("<ul><li>a<ul><li>b</li></ul></li><li>c</li></ul>")
    recs = [i for i in range(len(t)) if t.tag[i] == "li"]
    assert tree.own_texts(t, recs) == ["a", "b", "c"] and tree.nesting(t, recs) == [-1, 0, -1]


def test_tree_matching_and_rivals_on_a_flat_list():
    t = tree.parse("<body><ul>" + "<li><a href=x>t</a><p>x</p></li>" * 6 + "</ul></body>")
    kids, li = t.children(), [i for i in range(len(t)) if t.tag[i] == "li"]
    assert rivals.tree_match(t, kids, li[0], li[1], {}) == 3
    for found in (rivals.subtree_alignment(t), rivals.sibling_groups(t), rivals.path_program(t), rivals.path_signal(t)):
        assert any(sorted(s.records) == li for s in found)


def test_block_features_have_their_names():
    t = tree.parse("<div><p>2024-01-02 hello <a href=x>link</a></p></div>")
    f = dict(zip(tree.BLOCK_FEATURES, tree.block_features(t, 0, [1]), strict=True))
    assert f["link_ratio"] == pytest.approx(1 / 3) and f["date_ratio"] == 1.0 and len(f) == 14
