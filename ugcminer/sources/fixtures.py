"""Derived inputs: pure functions of the given tables. Choices come from md5 of ids, never from a random generator."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ugcminer.functions.urls import canonical
from ugcminer.functions.urls import host as url_host
from ugcminer.operators.queueing import seconds
from ugcminer.plans.runtime import load

#: A worked example: depth, tag and attribute names of a small thread of five comments and an advert, in preorder.
#: Comment 4 holds comment 5 as a reply; the advert repeats the avatar directly below the list.
_COMMENT = ((0, "li", ()), (1, "div", ("class",)), (2, "div", ("class",)), (3, "button", ()), (4, "img", ("src",)))


def worked_example() -> list[tuple[int, str, tuple[str, ...]]]:
    def comment(depth: int, paragraphs: int) -> list:
        return [(depth + d, tag, names) for d, tag, names in _COMMENT] + [(depth + 2, "p", ())] * paragraphs

    rows = [(0, "ul", ())] + comment(1, 3) + comment(1, 3) + comment(1, 5) + comment(1, 2) + [(2, "ul", ())] + comment(3, 3)
    return rows + [(1, "div", ("class",)), (2, "button", ()), (3, "img", ("src",))]


def pick(salt: str, key: Column, n: int) -> Column:
    """A number from 0 to n - 1 that depends on the key alone."""
    return (F.conv(F.substring(F.md5(F.concat(F.lit(f"{salt}:"), key.cast("string"))), 1, 6), 16, 10).cast("long") % n).cast("int")


TURNS_PER_THREAD = 4  # conversations of one thread
#: Depth of the i-th turn of a conversation by shape of its thread.
SHAPES = ("flat", "one", "chain")


def thread_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Comments of each thread in preorder: page_id, ord, conv_id, turn, depth, parent_ord, own_text, shape, family, host, lang.

    Four consecutive conversations make the thread of the page with their number; system turns are left out.
    """
    c = load(spark, sf_dir, "conversations").filter(F.coalesce(F.col("role"), F.lit("")) != "system").withColumn("page_id", F.floor(F.col("conv_id") / TURNS_PER_THREAD))
    p = load(spark, sf_dir, "pages").select("page_id", url_host(F.col("url")).alias("host"), F.regexp_extract("html", "<html lang=\"([a-z]+)\"", 1).alias("lang"))
    t = c.join(p, "page_id")
    page = Window.partitionBy("page_id").orderBy("conv_id", "turn")
    conv = Window.partitionBy("page_id", "conv_id").orderBy("turn")
    t = t.withColumns({"ord": F.row_number().over(page) - 1, "i": F.row_number().over(conv) - 1, "shape_no": pick("shape", F.col("host"), 3), "family": pick("family", F.col("host"), 4)})
    t = t.withColumn("depth", F.when(F.col("shape_no") == 0, 0).otherwise(F.least("i", "shape_no")))
    first = F.col("ord") - F.col("i")
    parent = F.when(F.col("depth") == 0, -1).when(F.col("depth") == 1, first).otherwise(first + 1)
    shape = F.element_at(F.array(*map(F.lit, SHAPES)), F.col("shape_no") + 1)
    return t.select("page_id", "ord", "conv_id", "turn", "depth", parent.alias("parent_ord"), F.col("text").alias("own_text"), shape.alias("shape"), "family", "host", "lang")


#: Page templates of comment sections: item tag, its class and other attributes, list tag and class, wrapper, class words of
#: the header. Each host puts endings of its own behind the class words.
TEMPLATES = (
    ("li", "comment", "", "ul", "children", "comments-area", ("avatar", "author", "posted", "actions", "like", "dislike", "reply", "comment-content")),
    ("div", "cmt-item", ' data-cmt="1"', "div", "cmt-replies", "cmt-thread", ("cmt-pic", "cmt-user", "cmt-date", "cmt-tools", "upvote", "downvote", "cmt-answer", "cmt-body")),
    ("li", "kommentar", ' role="listitem"', "ol", "antworten", "kommentare", ("profilbild", "verfasser", "datum", "aktionen", "gefällt", "missfällt", "antworten-btn", "kommentar-text")),
    ("section", "discussion-post", "", "div", "discussion-replies", "discussion", ("user-pic", "user-name", "post-time", "post-tools", "vote-up", "vote-down", "discuss-reply", "post-body")),
)


def _esc(text: Column) -> Column:
    return F.replace(F.replace(F.replace(F.coalesce(text, F.lit("")), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))


def host_endings(host: Column) -> Column:
    """Eight endings that a host puts behind its class words, as column ``__ends``."""
    digest = F.md5(F.concat(F.lit("own:"), host))
    at = F.transform(F.sequence(F.lit(1), F.lit(8)), lambda k: F.conv(F.substring(digest, k * 3, 3), 16, 10).cast("int") % len(ENDINGS) + 1)
    return F.transform(at, lambda k: F.element_at(F.array(*map(F.lit, ENDINGS)), k))


def _markup(*parts: str | tuple[str]) -> Column:
    """HTML of literal parts and, in tuples, class words in the host's own form."""
    return F.concat(*(F.concat(F.lit(x[0]), F.element_at("__ends", F.lit(sum(map(ord, x[0])) % 8 + 1))) if isinstance(x, tuple) else F.lit(x) for x in parts))


def _header(words: tuple[str, ...], ident: Column, small: Column) -> Column:
    pic, user, date, tools, like, dislike, reply, _ = words
    avatar = F.concat(_markup('<div class="', (pic,), '"><button class="u"><img src="/a/'), ident, F.lit('.png"></button></div>'))
    rest = F.concat(
        _markup('<a class="', (user,), '" href="/u/'), ident, F.lit('"><span class="n">user '), ident, _markup('</span></a><time class="', (date,), '">2024-05-'), F.lpad((ident.cast("int") % 28 + 1).cast("string"), 2, "0"),
        _markup('</time><span class="', (tools,), '"><button class="', (like,), '">+</button><button class="', (dislike,), '">-</button><button class="', (reply,), '">re</button></span>'),
    )
    return F.concat(F.lit('<div class="hd">'), avatar, F.when(small, F.lit('<a class="b" href="#">x</a>')).otherwise(rest), F.lit("</div>"))


def thread_pages(spark: SparkSession, sf_dir: str, small: bool = False, scarce: int | None = None, with_related: bool = True) -> DataFrame:
    """Pages whose comment section is rendered from conversations: page_id, url, host, lang, html, family, shape, comments.

    ``small`` gives headers of six nodes; ``scarce`` cuts threads to that many comments. Every page also gets a list of
    related articles, a flat section of other records.
    """
    t = thread_turns(spark, sf_dir)
    if scarce is not None:
        t = t.filter(F.col("ord") < scarce)
    nxt = F.coalesce(F.lead("depth").over(Window.partitionBy("page_id").orderBy("ord")), F.lit(0))
    ident = F.concat(F.lit("c"), F.col("ord").cast("string"))
    number = F.col("ord").cast("string")
    item = None
    t = t.withColumn("__ends", host_endings(F.col("host")))
    for k, (tag, own, more, list_tag, list_class, _, words) in enumerate(TEMPLATES):
        paragraphs = F.concat(F.lit("<p>"), F.regexp_replace(_esc(F.col("own_text")), "\n+", "</p><p>"), F.lit("</p>"))
        extra = F.element_at(F.array(F.lit(""), F.lit('<img src="/i.png" alt="">'), F.lit("<blockquote><p>quoted</p></blockquote>"), F.lit("<ul><li>one</li><li>two</li></ul>")), pick("extra", F.concat_ws(":", "page_id", "ord"), 4) + 1)
        open_ = F.concat(_markup(f'<{tag} class="', (own,), f'"{more} id="'), ident, F.lit('">'), _header(words, number, F.lit(small)), _markup('<div class="', (words[-1],), '">'), paragraphs, extra, _markup(f'</div><{list_tag} class="', (list_class,), '">'))
        html = F.concat(open_, F.repeat(F.lit(f"</{list_tag}></{tag}>"), F.col("depth") - nxt + 1))
        item = html if item is None else F.when(F.col("family") == k, html).otherwise(item)
    parts = t.select("page_id", "ord", "family", "shape", "host", item.alias("item"))
    g = parts.groupBy("page_id").agg(F.any_value("family").alias("family"), F.any_value("shape").alias("shape"), F.any_value("host").alias("host"), F.count(F.lit(1)).alias("comments"), F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("ord", "item"))), lambda x: x["item"]), "").alias("items"))
    section = None
    for k, (_, _, _, list_tag, _, wrapper, words) in enumerate(TEMPLATES):
        s = F.concat(
            _markup('<div class="', (wrapper,), '" id="', (wrapper,), f'"><h2>…</h2><{list_tag} class="list">'), F.col("items"),
            _markup('<div class="', (words[0],), f'"><button class="u"><img src="/ad.png"></button></div></{list_tag}></div>'),
        )
        section = s if section is None else F.when(F.col("family") == k, s).otherwise(section)
    p = load(spark, sf_dir, "pages")
    j = g.withColumn("__ends", host_endings(F.col("host"))).withColumn("section", section).drop("host").join(p, "page_id")
    related = _related(F.col("page_id"), url_host(F.col("url"))) if with_related else F.lit("")
    html = F.concat(F.substring_index("html", "</article>", 1), F.lit("</article>"), related, F.col("section"), F.lit("<footer>"), F.substring_index("html", "<footer>", -1))
    return j.select("page_id", "url", url_host(F.col("url")).alias("host"), F.regexp_extract("html", "<html lang=\"([a-z]+)\"", 1).alias("lang"), html.alias("html"), "family", "shape", F.col("comments").cast("int").alias("comments"))


#: Lists of other records: class of the wrapper, of the list, of an item.
LISTS = (("related-articles", "teasers", "teaser"), ("mostread", "ranking", "rank"), ("shopoffers", "offers", "offer"), ("newsticker", "headlines", "headline"))


def _related(key: Column, host: Column, items: int = 12) -> Column:
    """A flat list of other records. On half of the hosts they are teasers, on the others they look like comments: with a
    picture, a name, a date, a text and buttons. Class words are the host's own (``__ends``)."""
    words = F.element_at(F.array(*(F.array(*map(F.lit, x)) for x in LISTS)), pick("list", host, len(LISTS)) + 1)
    named = lambda i: F.concat(words[i], F.element_at("__ends", F.lit(i + 1)))

    def item(i: Column) -> Column:
        n = i.cast("string")
        head = F.concat(F.lit('<li class="'), named(2), _markup('"><div class="box"><a class="', ("pic",), '" href="/r/'), key.cast("string"), F.lit("/"), n, F.lit('"><img src="/t'), n, F.lit('.png"></a>'))
        teaser = F.concat(_markup('<h3 class="', ("hl",), '"><a href="/r/'), n, F.lit('">story '), n, _markup('</a></h3><p class="', ("lead",), '">lead</p><span class="', ("meta",), '"><time>2024-06-01</time><em>news</em></span></div></li>'))
        rich = F.concat(
            _markup('<a class="', ("by",), '" href="/w/'), n, F.lit('"><span class="n">writer '), n, _markup('</span></a><time class="', ("when",), '">2024-06-'), F.lpad((i % 28 + 1).cast("string"), 2, "0"), _markup('</time><p class="', ("lead",), '">'),
            F.repeat(F.lit("some words about this "), i % 4 + 1), _markup('</p><span class="', ("tools",), '"><button class="', ("save",), '">+</button><button class="', ("share",), '">-</button></span></div></li>'),
        )
        return F.concat(head, F.when(pick("rich", host, 2) == 0, teaser).otherwise(rich))

    all_ = F.array_join(F.transform(F.sequence(F.lit(0), F.lit(items - 1)), item), "")
    return F.concat(F.lit('<div class="'), named(0), F.lit('"><ul class="'), named(1), F.lit('">'), all_, F.lit("</ul></div>"))


def plain_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages without comments: the given ones that carry no thread, with their list of related articles."""
    t = thread_turns(spark, sf_dir).select("page_id").distinct()
    p = load(spark, sf_dir, "pages").join(t, "page_id", "left_anti").withColumn("__ends", host_endings(url_host(F.col("url"))))
    html = F.concat(F.substring_index("html", "</article>", 1), F.lit("</article>"), _related(F.col("page_id"), url_host(F.col("url"))), F.substring_index("html", "</article>", -1))
    return p.select("page_id", "url", url_host(F.col("url")).alias("host"), F.regexp_extract("html", "<html lang=\"([a-z]+)\"", 1).alias("lang"), html.alias("html"))


def thread_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, key (the id attribute of the container), ord, parent key, conv_id, turn, depth, own_text."""
    t = thread_turns(spark, sf_dir)
    return t.select("page_id", F.concat(F.lit("c"), F.col("ord").cast("string")).alias("key"), "ord", F.when(F.col("parent_ord") >= 0, F.concat(F.lit("c"), F.col("parent_ord").cast("string"))).alias("parent_key"), "conv_id", "turn", "depth", "own_text", "shape", "host")


#: Stems and labels of elements that load comments, by language, and of elements that do something else.
LOADER_STEMS = {"en": ("comment", "cmt", "discuss", "comments", "reply"), "de": ("kommentar", "kommentare", "comment", "diskussion", "cmt"), "es": ("comentario", "comentarios", "comment", "cmt", "opinion"), "fr": ("commentaire", "commentaires", "comment", "cmt", "reaction")}
LOADER_LABELS = {"en": ("Show 12 comments", "", "Join in", "Coments", ""), "de": ("12 Kommentare", "", "Mitreden", "Komentare", ""), "es": ("12 comentarios", "", "Participa", "Comentaros", ""), "fr": ("12 commentaires", "", "Réagir", "Comentaires", "")}
OTHER_STEMS = ("login", "share", "next", "subscribe", "menu", "follow", "print", "search", "policy")
OTHER_LABELS = ("Log in", "", "Next page", "Subscribe", "", "Follow", "Print", "", "Comment policy")
ENDINGS = ("Link", "Toggle", "Box", "Count", "Btn", "Open", "Area", "Bubble", "Top", "Drawer", "Ico", "Action", "")
PLACES = ("class", "id", "data-action", "name", "aria-controls")


def _one_of(options: tuple[str, ...], k: Column) -> Column:
    return F.element_at(F.array(*map(F.lit, options)), k + 1)


def clickable_elements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One comment-loading and one other element for each page: element_id, page_id, host, lang, tag, text, attrs, source, label.

    Words and attribute names are a host's own: a stem of its language with an ending, in an attribute of its choice;
    some loaders show no text, and some other elements a keyword. Half of the others are the page's first menu link.
    """
    p = load(spark, sf_dir, "pages").select("page_id", url_host(F.col("url")).alias("host"), F.regexp_extract("html", "<html lang=\"([a-z]+)\"", 1).alias("lang"), F.regexp_extract("html", '<a href="([^"]*)">', 1).alias("href"), F.regexp_extract("html", '<a href="[^"]*">([^<]*)</a>', 1).alias("link"))
    host, page = F.col("host"), F.col("page_id")

    def by_lang(table: dict[str, tuple[str, ...]], k: Column) -> Column:
        out = _one_of(table["en"], k)
        for lang in ("de", "es", "fr"):
            out = F.when(F.col("lang") == lang, _one_of(table[lang], k)).otherwise(out)
        return out

    def element(text: Column, stem: Column, salt: str, key: Column) -> Column:
        word = F.concat(stem, _one_of(ENDINGS, pick(f"{salt}-ending", key, len(ENDINGS))))
        attr = F.struct(_one_of(PLACES, pick(f"{salt}-place", key, len(PLACES))).alias("k"), word.alias("v"))
        role = F.struct(F.lit("data-t").alias("k"), F.substring(F.md5(F.concat(F.lit(salt), key.cast("string"))), 1, 6).alias("v"))
        return F.struct(text.alias("text"), F.array(attr, role).alias("attrs"))

    yes = element(by_lang(LOADER_LABELS, pick("label", host, 5)), by_lang(LOADER_STEMS, pick("stem", host, 5)), "loader", host)
    no = element(_one_of(OTHER_LABELS, pick("other", page, 9)), _one_of(OTHER_STEMS, pick("other", page, 9)), "other", F.concat_ws(":", host, page % 3))
    own = F.struct(F.col("link").alias("text"), F.array(F.struct(F.lit("href").alias("k"), F.col("href").alias("v"))).alias("attrs"))
    other = F.when(pick("half", page, 2) == 0, own).otherwise(no)
    both = F.explode(F.array(F.struct(F.lit(1).alias("label"), F.when(pick("tag", host, 2) == 0, "button").otherwise("a").alias("tag"), yes.alias("e")), F.struct(F.lit(0).alias("label"), F.when(pick("tag2", page, 2) == 0, "button").otherwise("a").alias("tag"), other.alias("e"))))
    r = p.select("page_id", "host", "lang", both.alias("r"))
    attrs = F.col("r.e.attrs")
    source = F.concat(F.lit("<"), F.col("r.tag"), F.array_join(F.transform(attrs, lambda a: F.concat(F.lit(" "), a["k"], F.lit('="'), a["v"], F.lit('"'))), ""), F.lit(">"), F.col("r.e.text"), F.lit("</"), F.col("r.tag"), F.lit(">"))
    return r.select((F.col("page_id") * 2 + F.col("r.label")).alias("element_id"), "page_id", "host", "lang", F.col("r.tag").alias("tag"), F.col("r.e.text").alias("text"), attrs.alias("attrs"), source.alias("source"), F.col("r.label").alias("label"))


def article_feed(spark: SparkSession, sf_dir: str, announce: bool = True) -> DataFrame:
    """page_id, url, canonical_url, host, category, arrival_s: page p arrives with event 20 p; every seventh is announced twice."""
    p = load(spark, sf_dir, "pages").select("page_id", "url")
    e = load(spark, sf_dir, "events").select("event_id", seconds(F.col("ts")).alias("arrival_s"), F.col("event_type").alias("category"))
    twice = F.when(F.col("page_id") % 7 == 0, F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0))) if announce else F.array(F.lit(0))
    d = p.select("page_id", "url", F.explode(twice).alias("again")).withColumn("event_id", F.col("page_id") * 20 + F.col("again"))
    url = F.when(F.col("again") == 1, F.concat(F.regexp_replace("url", "#.*$", ""), F.when(F.col("url").contains("?"), F.lit("&")).otherwise(F.lit("?")), F.lit("utm_source=feed#top"))).otherwise(F.col("url"))
    return d.withColumn("url", url).join(e, "event_id").select("page_id", "again", "url", canonical(F.col("url")).alias("canonical_url"), url_host(F.col("url")).alias("host"), "category", "arrival_s")


def comment_arrivals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """article_id, comment_ts, comment_s: events of a user are the comments of one article."""
    e = load(spark, sf_dir, "events")
    return e.select(F.col("user_id").alias("article_id"), F.col("ts").cast("timestamp").alias("comment_ts"), seconds(F.col("ts")).alias("comment_s"))


def simulated_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a page with the article whose comments it gets: page_id, host, category, article_id, arrival_s."""
    users = load(spark, sf_dir, "events").agg(F.countDistinct("user_id").alias("users"))
    f = article_feed(spark, sf_dir, announce=False).select("page_id", "host", "category", "arrival_s", F.lit(1).alias("one"))
    return f.join(users.withColumn("one", F.lit(1)), "one").select("page_id", "host", "category", (F.col("page_id") % F.col("users")).alias("article_id"), "arrival_s")
