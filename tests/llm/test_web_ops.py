"""Vectors, pages, captures and the pipeline against brute force, and their edge cases."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from ugcminer.llm import main_text, nearest, revisits
from ugcminer.llm.queries import oracle_sql, queries


def test_neighbours_against_brute_force(spark):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(300, 8)).astype(np.float32)
    x[50:90] = x[50]  # one common vector: ties go to smaller ids
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(300, None), (301, [0.0] * 8), (302, [float("nan")] * 8), (303, [1.0] * 7 + [float("inf")]), (304, [1.0] * 7 + [None]), (None, [1.0] * 8), (320, [2.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").withColumn("score", F.lit("mine"))
    got = {}
    for r in nearest.embedding_neighbours(df).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    assert sorted(got) == list(range(0, 300, 20))
    d = x.astype(float)
    for q, found in got.items():
        s = d @ d[q]
        best = sorted((i for i in range(300) if i != q), key=lambda i: (-round(s[i], 12), i))[:20]
        assert [i for i, _ in found] == best and np.allclose([v for _, v in found], s[best], rtol=1e-12)
    assert nearest.embedding_neighbours(df.limit(0)).count() == 0


def test_repeated_rows_and_overflow_against_brute_force(spark):
    rng = np.random.default_rng(14)
    rows = [(i, (rng.normal(size=4) * 10.0 ** rng.choice([-160, 0, 150, 153, 200])).tolist()) for i in range(60)]
    rows += [rows[k] for k in (0, 0, 20, 33, 34, 35)] + [(33, [5.0, 5.0, 5.0, 5.0]), (40, [1e3, -1e3, 0.0, 1.0])]
    got = {}
    for r in nearest.embedding_neighbours(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>").repartition(3)).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    with np.errstate(all="ignore"):
        for q in (0, 20, 40):
            score = {}
            for i, v in rows:
                for j, w in rows:
                    if i == q and j != q:
                        s = np.einsum("i,i->", np.array(v), np.array(w))
                        score[j] = max(score.get(j, -np.inf), -np.inf if np.isnan(s) else s)
            want = sorted(score.items(), key=lambda x: (-x[1], x[0]))[:20]
            assert [i for i, _ in got[q]] == [i for i, _ in want] and np.allclose([s for _, s in got[q]], [s for _, s in want], rtol=1e-12)


@settings(max_examples=40, deadline=None)
@given(st.lists(st.lists(st.floats(-1e3, 1e3, width=32), min_size=5, max_size=5), min_size=2, max_size=12))
def test_bounds_hold(rows):
    x = np.array(rows, float)
    code, scale, error = nearest.quantise(x)
    near = (code.astype(float) @ code.T.astype(float)) * scale[:, None] * scale
    decoded = np.sqrt(((code * scale[:, None]) ** 2).sum(axis=1))
    width = error[:, None] * decoded + np.sqrt((x**2).sum(axis=1))[:, None] * error
    assert (np.abs(x @ x.T - near) <= width * (1 + 1e-9) + 1e-9 * (1 + np.abs(near))).all()


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(0, 4), max_size=14), st.lists(st.integers(0, 4), max_size=14))
def test_common_subsequence_is_longest(a, b):
    best = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i in range(len(a)):
        for j in range(len(b)):
            best[i + 1][j + 1] = best[i][j] + 1 if a[i] == b[j] else max(best[i][j + 1], best[i + 1][j])
    pairs = main_text.common(a, b)
    assert len(pairs) == best[-1][-1] and all(a[i] == b[j] for i, j in pairs)
    assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(pairs, pairs[1:], strict=False))


PAGE = "<html><head><title>t</title></head><body><header>top</header><nav><a href=x>m</a></nav><div class='cookie-notice'>c</div>{main}<aside>s</aside><form>f</form><div class=ad>ad</div><script>x('</p>')</script><footer>&copy;</footer></body></html>"


def test_main_text(spark):
    article = PAGE.format(main="<article><h1>Title &amp; more</h1><p>one  <b>two</b>\n three<br>four<p>five<ul><li>a<li>b</ul><section id=comments><p>nice!</p></section></article>")
    rows = [(1, "http://h/a/1", article), (2, "http://h/a/2", PAGE.format(main="<main><p>x</p></main>")), (3, None, None), (4, "", ""), (5, "http://h/b/9", "plain text"), (5, "http://h/b/9", "plain text")]
    open_ = "<body><div>Site name</div><div>Subscribe now</div><p>{}</p><div>All rights</div></body>"
    rows += [(10 + k, f"http://open/{d}/{k}", open_.format(f"text number {k}")) for k in range(4) for d in "x"]
    got = {}
    for r in main_text.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("text", F.lit("mine"))).collect():
        got.setdefault(r.page_id, []).append((r.text, r.n_chars))
    assert got[1] == [(t := "Title & more\n\none two three four\n\nfive\n\na\n\nb", len(t))]
    assert got[2] == [("x", 1)] and got[3] == [("", 0)] and got[4] == [("", 0)] and len(got[5]) == 2
    assert [got[10 + k] for k in range(4)] == [[(f"text number {k}", 13)] for k in range(4)]
    assert main_text.main_text(spark.createDataFrame([], "page_id bigint, url string, html string")).count() == 0


def test_copies_and_shared_passages_keep_their_text(spark):
    page = "<body><div>Site name</div><p>{}</p><div>All rights</div></body>".format
    rows = [(1, "http://two/a", "alone"), (2, "http://two/b", "alone")]  # a host of two equal pages
    rows += [(k, f"http://copies/x/{k}", page("article")) for k in range(10, 14)] + [(k, f"http://copies/x/{k}", page(f"text {k}")) for k in range(14, 17)]
    rows += [(20 + k, "http://again/x/1", page(f"capture</p><p>{k}")) for k in range(3)] + [(30 + k, f"http://again/x/{k + 2}", page(f"other {k}")) for k in range(2)]
    rows += [(40 + k, f"http://pass/x/{k}", page(f"own {k}</p><p>{'quoted' if k in (2, 3) else k}")) for k in range(6)]
    rows += [(50, "http://dirs/a/1", page("one")), (51, "http://dirs/b/1", page("two")), (52, "http://dirs/c/1", page("three"))]  # cells of one page each
    got = {r.page_id: r.text for r in main_text.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got[1] == got[2] == "alone"
    assert all(got[k] == "article" for k in range(10, 14)) and all(got[k] == f"text {k}" for k in range(14, 17))
    assert all(got[20 + k] == f"capture\n\n{k}" for k in range(3)) and all(got[30 + k] == f"other {k}" for k in range(2))
    assert all(got[40 + k] == f"own {k}\n\n{'quoted' if k in (2, 3) else k}" for k in range(6))
    assert [got[k] for k in (50, 51, 52)] == ["one", "two", "three"]


PLAIN = [
    ("<article><h1>T</h1><p>first</p><div class='alert-box'><p>second</p></div><figure class='promo'>third</figure><p id='related-work'>fourth</p></article>", "T\n\nfirst\n\nsecond\n\nthird\n\nfourth"),
    ("<article>teaser</article><div id='content'>body</div>", "teaser\n\nbody"),
    ("<article><p>text</p><article>a reader</article></article><div class='ad'>buy</div><nav>menu</nav>", "text"),
]


@pytest.mark.parametrize("html,text", PLAIN)
def test_articles_are_not_cut(spark, html, text):
    got = main_text.main_text(spark.createDataFrame([(1, "http://h/1", html)], "page_id bigint, url string, html string")).first()
    assert (got.text, got.n_chars) == (text, len(text))


def test_long_alignments_take_linear_space(monkeypatch):
    rng = np.random.default_rng(3)
    for n, m, kinds in ((300, 280, 5), (500, 40, 300), (64, 700, 40)):
        a, b = rng.integers(0, kinds, n).tolist(), rng.integers(0, kinds, m).tolist()
        monkeypatch.setattr(main_text, "TABLE", 1 << 40)
        whole = main_text.common(a, b)
        monkeypatch.setattr(main_text, "TABLE", 64)
        halved = main_text.common(a, b)
        assert len(halved) == len(whole) and all(a[i] == b[j] for i, j in halved)
        assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(halved, halved[1:], strict=False))


def test_differencing_against_brute_force(spark, monkeypatch):
    rng = np.random.default_rng(8)
    shared = [f"shared {k}" for k in range(6)]
    rows, n = [], 0
    for h in range(3):
        for k in rng.permutation(23 if h else 2).tolist():  # one host has too few pages
            lines = [x for x in shared if rng.random() < 0.8] + [f"own {h} {k}"] + [x for x in shared[::-1] if rng.random() < 0.3]
            rows.append((n, f"http://h{h}.org/{'ab'[k % 2]}/p{k:03}", lines))
            n += 1
    rows += [(n, rows[5][1], rows[5][2]), (n + 1, rows[9][1] + "?again", ["another capture", *rows[9][2]])]
    want = {}
    for host in range(3):
        own = [r for r in rows if r[1].startswith(f"http://h{host}")]
        first = {}  # lines -> the first address with them
        for _, url, lines in own:
            u = url.split("?")[0]
            first[tuple(lines)] = min(first.get(tuple(lines), u), u)
        order = sorted(set(first.values()))
        at = {}
        for i, url, lines in own:
            at.setdefault(first[tuple(lines)], []).append((i, lines))
        for _, url, lines in own:
            k = order.index(first[tuple(lines)])
            mates = [order[j] for j in (k - 1, k + 1, k - 2, k + 2) if 0 <= j < len(order)][:2]
            for i, _, x in own:
                if x is lines:
                    hit = [{p for p, _ in main_text.common(lines, min(at[mate])[1])} for mate in mates]
                    gone = set.intersection(*hit) if len(hit) == 2 else set()
                    want[i] = "\n\n".join(t for p, t in enumerate(lines) if p not in gone)
    df = spark.createDataFrame([(i, u, "".join(f"<div>{x}</div>" for x in lines)) for i, u, lines in rows], "page_id bigint, url string, html string")
    for cell, parts in ((512, 2), (3, 7), (4, 1)):
        monkeypatch.setattr(main_text, "CELL", cell)
        got = {r.page_id: r.text for r in main_text.main_text(df.repartition(parts)).collect()}
        assert {k: v for k, v in got.items() if v != want[k]} == {}, cell


def test_parts_of_a_template_are_found_by_alignment(spark):
    """Parts have other words on each page; the alignment finds their places, and tags settle only what it leaves open."""
    page = "<body><nav><a>menu {0}</a> <a>more</a></nav><div class='ad x{0}'>buy {0}</div>{1}<article><h1>T</h1><p>text {0}</p></article><footer>foot {0}</footer></body>".format
    hint = "<div class='{}'><p>a <b>hinted</b> line {}</p><p>second</p></div>".format
    rows = [(k, f"http://h/{k}", page(k, hint("ad-hoc-report", k) if k == 2 else hint("cookie-notice", k) if k > 3 else "")) for k in range(7)]
    rows += [(10 + k, f"http://two/{k}", page(k, hint("ad-hoc-report", k) if k else "")) for k in range(2)]  # too few for an alignment
    rows += [(20 + k, f"http://some/{k}", f"<p>own {k}</p>" + ("<aside>once</aside>" if k == 1 else "")) for k in range(3)]
    got = {r.page_id: (r.text, r.n_template, r.n_marked) for r in main_text.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    text = "T\n\ntext {}".format
    assert [got[k] for k in (0, 1, 3)] == [(text(k), 3, 0) for k in (0, 1, 3)]
    assert got[2] == ("a hinted line 2\n\nsecond\n\n" + text(2), 3, 0)  # no neighbour has it: the page's own
    assert got[4] == (text(4), 3, 1) and got[5] == (text(5), 4, 0)  # shared with one neighbour, with both
    assert [got[10 + k] for k in range(2)] == [(text(0), 0, 3), (text(1), 0, 4)]
    assert [got[20 + k] for k in range(3)] == [("own 0", 0, 0), ("own 1", 0, 1), ("own 2", 0, 0)]


def test_template_of_random_pages_against_brute_force(spark):
    rng = np.random.default_rng(11)
    kinds = [("<nav>{}</nav>", "named"), ("<aside class='a{}'>{}</aside>", "named"), ("<div class='top-menu'>{}</div>", "hinted"), ("<div id='ad-{}'>{}</div>", "hinted"), ("<p>site</p>", "open"), ("<p>rights</p>", "open"), ("<p>own {}</p>", "open"), ("<article>story {}</article>", "kept"), ("<article>same</article>", "kept")]
    pages = []
    for k in range(40):
        used = [j for j in rng.permutation(len(kinds)) if rng.random() < 0.7]
        pages.append([(j, kinds[j][1], kinds[j][0].replace("{}", f"{k}")) for j in used])
    plain = [tuple(h for _, kind, h in page if kind in ("open", "kept")) for page in pages]
    first = {}
    for k, x in enumerate(plain):
        first.setdefault(x, k)
    order = sorted(set(first.values()))
    want = {}
    for k, page in enumerate(pages):
        at = order.index(first[plain[k]])
        mates = [order[j] for j in (at - 1, at + 1, at - 2, at + 2) if 0 <= j < len(order)][:2]
        unit = lambda page: [h if kind == "open" else j for j, kind, h in page if kind != "kept"]
        hits = [{i for i, _ in main_text.common(unit(page), unit(pages[m]))} for m in mates]
        stays, template, marked, i = [], 0, 0, 0
        for _, kind, h in page:
            n = -1 if kind == "kept" else sum(i in x for x in hits)
            i += kind != "kept"
            template += n == 2
            marked += 0 <= n < 2 and (kind == "named" or kind == "hinted" and n == 1)
            if n < 0 or (kind == "open" and n < 2) or (kind == "hinted" and n == 0):
                stays.append(h.split(">")[1].split("<")[0])
        want[k] = ("\n\n".join(stays), template, marked)
    df = spark.createDataFrame([(k, f"http://h/{k:02}", "".join(h for _, _, h in page)) for k, page in enumerate(pages)], "page_id bigint, url string, html string")
    got = {r.page_id: (r.text, r.n_template, r.n_marked) for r in main_text.main_text(df.repartition(5)).collect()}
    assert {k: (v, want[k]) for k, v in got.items() if v != want[k]} == {} and len(got) == 40
    assert sum(v[1] for v in got.values()) and any(v[2] for v in got.values())


@pytest.mark.parametrize("html,text", [
    ("<body><div class='page with-sidebar'><nav>m</nav><article><p>text</p><form>f</form></article><div class=sidebar>s</div></div></body>", "text"),
    ("<form id='whole'><header>top</header><main><p>text</p></main><footer>f</footer></form>", "text"),
    ("<article>text</article><div class='comments-area'><article>a reader</article></div><form><article>preview</article></form>", "text"),
])
def test_wrappers_do_not_hide_the_article(spark, html, text):
    assert main_text.main_text(spark.createDataFrame([(1, "http://h/1", html)], "page_id bigint, url string, html string")).first().text == text


def test_wrapped_pages_without_an_article_keep_their_text(spark):
    page = "<body><div class='page with-sidebar'><nav>m {0}</nav><p>site</p><p>a <i>text</i> {0}</p><aside>s {0}</aside></div></body>".format
    rows = [(k, f"http://h/{k}", page(k)) for k in range(4)] + [(9, "http://i/", "<div class='cookie-notice'>c</div><article></article>")]
    got = {r.page_id: (r.text, r.n_template) for r in main_text.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got == {**{k: (f"a text {k}", 3) for k in range(4)}, 9: ("", 0)}


def test_given_pages_lose_their_template_by_alignment(spark):
    import html
    import re

    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    got = {r.page_id: r for r in queries()["op10_main_text"](spark, "/root/testdata/sf0.01").collect()}
    addresses = {}
    for r in pages.collect():
        blocks = re.split(r"</?(?:h1|p)>", re.search(r"<article>(.*?)</article>", r.html, re.S)[1])
        lines = [" ".join(html.unescape(re.sub("<[^>]*>", " " if "<br" in b else "", b)).split()) for b in blocks]
        assert got[r.page_id].text == "\n\n".join(x for x in lines if x)
        addresses.setdefault(r.url.split("/")[2].lower(), {}).setdefault(r.url.split("?")[0], []).append(got[r.page_id])
    for found in addresses.values():
        for r in (r for rows in found.values() for r in rows):
            assert r.n_template + r.n_marked == 3
            assert r.n_marked == 0 if len(found) > 4 else True
    assert sum(r.n_template for r in got.values()) > 600


def test_a_very_long_page_and_many_lines(spark):
    long = "".join(f"<p>line {i}</p>" for i in range(20_000))
    rows = [(1, "http://h/1", long), (2, "http://h/2", long + "<p>x</p>"), (3, "http://h/3", "<p>line 7</p><p>y</p>"), (4, "http://h/4", "<p>line 7</p>" + "z " * 100_000)]
    got = {r.page_id: r.text for r in main_text.main_text(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got[1].count("\n\n") == 19_998 and "line 7\n" not in got[1] and got[3] == "y" and len(got[4]) == 199_999


def test_revisits(spark):
    t0 = 1_700_000_000
    rows = [
        ("r1", "response", "http://a/x", t0, 200, {"etag": '"1"', "content-length": "9", "cache-control": "old", "server": "s"}, "d1"),
        ("r2", "response", "https://A/x#f", t0 + 9000, 200, {"etag": '"2"'}, "d2"),
        ("r3", "response", "http://a/x", t0 + 9500, 304, {"etag": '"3"'}, "d3"),
        ("v0", "revisit", "http://a/x", t0, 304, {"etag": '"1"'}, None),
        ("v1", "revisit", "http://a/x/", t0 + 5, 304, {"etag": 'W/"1"', "content-length": "0", "cache-control": "new", "expires": "soon"}, None),
        ("v2", "revisit", "http://a/x", t0 + 8999, 304, {"etag": '"2"'}, None),
        ("v3", "revisit", "http://a/x", t0 + 10000, 304, {"etag": '"2"'}, None),
        ("v4", "revisit", "http://a/x", t0 + 10000, 304, {}, None),
        ("v4", "revisit", "http://a/x", t0 + 10000, 304, {}, None),
        ("v5", "revisit", None, t0, 304, None, None),
        ("v6", "revisit", "http://b/", t0, 304, {"etag": "x"}, None),
    ]
    df = spark.createDataFrame(rows, "record_id string, type string, uri string, ts bigint, status int, headers map<string,string>, digest string")
    got = {}
    for r in revisits.resolve_revisits(df.withColumn("outcome", F.lit("mine"))).collect():
        got.setdefault(r.record_id, []).append(r)
    outcome = {k: (v[0].outcome, v[0].response_id) for k, v in got.items()}
    assert outcome == {"v0": ("missing", None), "v1": ("resolved", "r1"), "v2": ("mismatch", "r1"), "v3": ("resolved", "r2"), "v4": ("unconfirmed", "r2"), "v5": ("missing", None), "v6": ("missing", None)}
    assert len(got["v4"]) == 2 and got["v1"][0].headers == {"etag": 'W/"1"', "content-length": "9", "cache-control": "new", "server": "s", "expires": "soon"} and got["v1"][0].digest == "d1"
    assert revisits.resolve_revisits(df.limit(0)).count() == 0


@settings(max_examples=30, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 20), st.booleans()), max_size=30))
def test_as_of_against_a_loop(spark, captures):
    rows = [(i, "response" if full else "revisit", "http://a/", t * 1000, 200 if full else 304, {"etag": "e"}, str(i)) for i, (t, full) in enumerate(captures)]
    df = spark.createDataFrame(rows, "record_id bigint, type string, uri string, ts bigint, status int, headers map<string,string>, digest string")
    got = {r.record_id: r.response_id for r in revisits.resolve_revisits(df, slot=3000).collect()}
    want = {i: max(((r[3], r[0]) for r in rows if r[1] == "response" and r[3] < t * 1000), default=(0, None))[1] for i, (t, full) in enumerate(captures) if not full}
    assert got == want


def test_warc_round_trip(spark, tmp_path):
    recs = [{"record_id": f"<urn:{k}>", "type": "response" if k % 2 else "revisit", "uri": f"http://a/{k}", "ts": 1_700_000_000 + k, "status": 200 if k % 2 else 304, "headers": {"etag": str(k)}, "payload": b"x\r\n" * k} for k in range(5)]
    (tmp_path / "a.warc.gz").write_bytes(revisits.warc_bytes(recs))
    (tmp_path / "b.warc").write_bytes(revisits.warc_bytes(recs, False)[:-20])
    got = revisits.read_warc(spark, f"file://{tmp_path}").collect()
    good = [r for r in got if r.error is None]
    assert len(good) == 9 and len(got) == 10
    for r in good:
        w = recs[int(r.record_id[5:-1])]
        assert (r.type, r.uri, r.ts, r.status, r.headers, bytes(r.payload)) == (w["type"], w["uri"], w["ts"], w["status"], w["headers"], w["payload"])


def test_broken_records_cost_only_themselves():
    good = lambda k, **more: {"record_id": f"r{k}", "type": "response", "uri": "http://a/", "ts": 1_700_000_000 + k, "status": 200, "headers": {"etag": str(k)}, "payload": b"p" * k} | more
    one = [revisits.warc_bytes([good(k)], False) for k in range(5)]
    wrong = one[1].replace(b"WARC-Date", b"WARC-Nothing"), one[2].replace(b"Content-Length: ", b"Content-Length: 99999")
    found = [r["record_id"] if r["error"] is None else "-" for r in revisits.parse_warc(one[0] + wrong[0] + wrong[1] + b"noise\r\n" + one[3] + one[4])]
    assert [x for x in found if x != "-"] == ["r0", "r3", "r4"] and found.count("-") == 2
    packed = [revisits.warc_bytes([good(k)]) for k in range(4)]
    spoilt = packed[1][:12] + bytes([packed[1][12] ^ 255]) + packed[1][13:]
    found = [r["record_id"] if r["error"] is None else "-" for r in revisits.parse_warc(packed[0] + spoilt + packed[2] + packed[3][:-30])]
    assert "r0" in found and "r2" in found and found[-1] == "-"
    assert [r["record_id"] for r in revisits.parse_warc(revisits.gzip.compress(b"".join(one)))] == [f"r{k}" for k in range(5)]
    assert list(revisits.parse_warc(b"")) == []
    http = b"HTTP/1.1 200 -\r\netag: 1\r\n  more\r\n\tand more\r\n\r\nbody"
    record = b"WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: f\r\nWARC-Date: 2024-01-01T00:00:00Z\r\nContent-Length: %d\r\n\r\n" % len(http)
    r = next(revisits.parse_warc(record + http))
    assert r["headers"] == {"etag": "1 more and more"} and r["payload"] == b"body" and r["digest"].startswith("sha1:")


def test_only_not_modified_revisits_of_whole_responses(spark):
    t0 = 1_700_000_000
    same, not_modified = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", revisits.NOT_MODIFIED
    rows = [
        ("r1", "response", None, "http://a/x", t0, 200, {}, "d1"), ("r2", "response", None, "http://a/x", t0 + 10, 404, {}, "d2"), ("r3", "response", None, "http://a/x", t0 + 11, 206, {}, "d3"),
        ("r4", "response", None, "http://a/x", t0 + 12, 500, {}, "d4"), ("r5", "response", None, "http://a/x", t0 + 13, None, {}, "d5"),
        ("v1", "revisit", not_modified, "http://a/x", t0 + 20, 304, {}, None), ("v2", "revisit", same, "http://a/x", t0 + 20, 200, {}, "d1"), ("v3", "revisit", same, "http://a/x", t0 + 20, 304, {}, "d1"),
        ("v4", "revisit", None, "http://a/x", t0 + 20, 200, {}, None), ("v5", "revisit", not_modified, "http://a/x", t0 + 20, None, None, None), ("v6", "revisit", None, "http://a/x", t0 + 20, None, None, None),
    ]
    df = spark.createDataFrame(rows, "record_id string, type string, profile string, uri string, ts bigint, status int, headers map<string,string>, digest string")
    got = {r.record_id: (r.outcome, r.response_id, r.digest) for r in revisits.resolve_revisits(df).collect()}
    assert got == {"v1": ("resolved", "r1", "d1"), "v5": ("resolved", "r1", "d1"), **{f"v{k}": ("other", None, None) for k in (2, 3, 4, 6)}}


def test_records_read_from_files_resolve(spark, tmp_path):
    big = "x" * 3_000_000  # a payload of several chunks
    rows = [(1, "http://h/1", big), (2, None, None), (3, "http://h/3", "")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    read = revisits.warc_captures(pages)
    assert {r.n for r in read.filter("type = 'response'").select(F.length("payload").alias("n")).collect()} == {3_000_000, 0}
    a, b = (sorted(map(repr, revisits.revisit_report(pages.filter("url IS NOT NULL"), through).collect())) for through in (True, False))
    assert a == b and len(a) == 2


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_sql_twins(spark, name):
    import duckdb

    sf = "/root/testdata/sf0.01"
    c = duckdb.connect()
    for t in ("documents", "pages"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    rows = c.execute(oracle_sql()[name])
    names = [d[0] for d in rows.description]
    want = sorted(map(repr, rows.fetchall()))
    got = queries()[name](spark, sf)
    assert sorted(got.columns) == sorted(names)
    assert sorted(repr(tuple(r)) for r in got.select(names).collect()) == want


def test_pipeline_stages_against_brute_force(spark):
    import corpus_pipeline as p
    from tests_llm_reference import shingles

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    cols = docs.columns
    quality = p.quality_rules(spark, docs, sf)
    kept = {r.doc_id for r in quality.collect()}
    report = {r.doc_id: r.kept for r in queries()["op9_quality_rules"](spark, sf).collect()}
    assert kept == {d for d, k in report.items() if k} and quality.columns == cols
    stored = spark.createDataFrame(quality.collect(), docs.schema)
    lang = p.language_id(spark, stored, sf)
    rows = lang.collect()
    assert lang.columns == cols and len(rows) >= 0.98 * len(kept)
    near = p.near_duplicates(spark, spark.createDataFrame(rows, docs.schema), sf).collect()
    rows.sort(key=lambda r: r.doc_id)
    sets = [shingles(r.text) for r in rows]
    stays = {r.doc_id for r in near}
    for i, r in enumerate(rows):
        most = max((len(sets[i] & sets[j]) / len(sets[i] | sets[j]) for j in range(len(rows)) if j != i), default=0)
        if most < 0.7:
            assert r.doc_id in stays
        if any(sets[i] == sets[j] for j in range(i)):
            assert r.doc_id not in stays
    stored = spark.createDataFrame(near, docs.schema)
    mix = p.source_mixture(spark, stored, sf)
    words = sum(len((r.text or "").split()) for r in near)
    stream = mix.collect()
    assert mix.columns == cols and abs(sum(len((r.text or "").split()) for r in stream) - words) <= 20
    packed = p.packing(spark, spark.createDataFrame(stream, docs.schema), sf).collect()
    assert {r.doc_id for r in packed} == {r.doc_id for r in stream} and max(r.offset + r.length for r in packed) <= 2048
    assert len(p.STAGES) == 5
    assert {r.doc_id for r in p.run(spark, sf).collect()} == {r.doc_id for r in packed}
