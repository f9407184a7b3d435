import hashlib
import random
import re

from pyspark.sql import functions as F

from progagg.llm import html_text as ht


def text(html):
    return ht.page_text(html)


def test_article_only():
    page = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p><article>no</article>";</script></head><body>
    <nav><ul><li>menu</li></ul></nav><div class="ad">buy</div><article><header>by line</header><h1>Head &amp; &#x4e2d;</h1><p><b>One   two<br><p>three &lt;b&gt; <a href="x>y">link</a></p>
    <div class="cookie-notice">notice</div><aside>side</aside><form>f</form><!-- gone --><ul><li>a<li>b</ul><section id="comments"><p>reader</p></section></article><footer>foot</footer>"""
    assert text(page) == "Head & 中\nOne two\nthree <b> link\na\nb"


def test_odd_markup():
    assert text("<article><p>cut off") == "cut off"
    assert text("<main><article>in</article> out</main>") == "in"
    assert text("<main>only main</main>") == "only main"
    assert text("<article>a</article><article>b</article>") == "a\nb"
    assert text("<article></article>") == "" and text("") is None and text("plain") is None
    assert text("<article>1 < 2 & 3 &nbsp; x</article>") == "1 < 2 & 3 x"
    assert text("<article><script>if (a < b) {}</script>t<noscript>n</noscript></article>") == "t"
    assert text("<article>" + "<div>" * 300 + "deep" + "</div>" * 300 + "</article>") == "deep"


def test_templates_go_and_repeated_articles_stay(spark):
    def plain(body, note="<div>Same note on every page</div>"):
        return f"<html><body><div><p>Site name</p></div>{note}<p>{body}</p></body></html>"

    rows = [(k, f"http://h.example/{k}", plain(f"own text {k}")) for k in range(4)]
    rows += [(10, "http://other.example/1", plain("own text 10")), (11, None, None), (12, "http://h.example/x", ""), (None, "http://h.example/y", plain("no id")), (0, "http://h.example/0", plain("own text 0"))]
    rows += [(20 + k, f"http://m.example/{k}", "<article><p>The same story everywhere</p></article>") for k in range(5)]
    pages = spark.createDataFrame([(*r, "z") for r in rows], "page_id long, url string, html string, text string")
    got = [(r.page_id, r.text, r.n_chars) for r in ht.extract_main_text(pages).collect()]
    assert len(got) == len(rows) and all(n == len(t) for _, t, n in got)
    by_id = {i: t for i, t, _ in got}
    assert by_id[1] == "own text 1" and by_id[None] == "no id"
    assert by_id[10] == "Site name\nSame note on every page\nown text 10"  # once on its host
    assert by_id[11] == by_id[12] == "" and by_id[20] == by_id[24] == "The same story everywhere"
    assert [i for i, _, _ in got].count(0) == 2
    assert ht.extract_main_text(pages.limit(0)).count() == 0


def test_given_pages_hold_documents(spark, sf):
    from progagg.llm.queries import queries

    flat = lambda t: re.sub(r"\s+", " ", t).strip()
    documents = {flat(r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect() if r.text}
    rows = queries()["op7_template_text"](spark, sf).collect()
    bodies = [flat(r.text.split("\n", 1)[1]) for r in rows if "\n" in r.text]
    assert len(bodies) > 30 and sum(b in documents for b in bodies) >= 0.95 * len(bodies)


def test_templates_inside_articles_go(spark):
    def page(k, tag):
        return f"<body><{tag}><p>own words of page {k} that no other page has, long enough to be most of the text</p><div><p>Share this</p></div><ul><li>menu</li></ul></{tag}></body>"

    rows = [(k, f"http://h.example/{k}", page(k, "article" if k % 2 else "main")) for k in range(6)] + [(9, "http://other.example/", page(9, "main"))]
    story = "<p>first half of the story</p><p>other half of the story</p>"
    rows += [(20 + k, f"http://m.example/{k}", f"<p>chrome {k}</p><article>{story}</article>") for k in range(5)]
    got = {r.page_id: r.text for r in ht.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for k in range(6):
        assert got[k] == f"own words of page {k} that no other page has, long enough to be most of the text"
    assert got[9].endswith("\nShare this\nmenu")  # once on its host
    assert {got[20 + k] for k in range(5)} == {"first half of the story\nother half of the story"}


def test_copies_and_rare_paragraphs_stay(spark):
    copy = "<body><div><p>A page without an article</p></div><p>stored many times</p></body>"
    rows = [(k, f"http://copies.example/{k}", copy) for k in range(5)]
    rows += [(100 + k, f"http://large.example/{k}", f"<div><p>Site name</p></div><p>text {k}</p>" + ("<p>Thank you.</p>" if k < 3 else "")) for k in range(80)]
    rows += [(200 + k, f"http://large.example/{k}", f"<p>chrome {k}</p><article><p>one {k % 2}</p><p>story</p><p>told</p><p>often</p></article>") for k in range(6)]
    got = {r.page_id: r.text for r in ht.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert {got[k] for k in range(5)} == {"A page without an article\nstored many times"}
    assert got[100] == "text 0\nThank you." and got[150] == "text 50"
    assert got[200] == "one 0\nstory\ntold\noften"


def test_class_words_drop_no_article():
    for attrs in ('class="with-sidebar"', 'class="no-sidebar"', 'class="x has-banner"', 'id="search-results"', 'class="sidebar"', 'id="comments"'):
        assert text(f"<div {attrs}><div><article><p>kept</p></article></div></div>") == "kept"
        assert text(f"<main {attrs}><p>kept</p></main>") == "kept"
    assert text('<article><p>a</p><section id="search-methods">b</section><div class="discussion">c</div><p>d <math><mi>x</mi><annotation>\\x</annotation></math></p><div class="share-menu">e</div></article>') == "a\nb\nc\nd x"
    assert text('<article>a<div class="related"><article>b</article></div></article>') == "a\nb"


def test_deep_pages_need_no_recursion(spark):
    deep = "<div>" * 50_000 + "bottom" + "</div>" * 50_000
    stairs = "".join(f"<div>s{k}" for k in range(3_000))
    assert text(f"<article>{deep}</article>") == "bottom"
    assert text(f"<article>{stairs}").count("\n") == 2_999
    rows = [(k, f"http://d.example/{k}", f"<p>page {k}</p>{deep}") for k in range(3)] + [(9, "http://e.example/", stairs)]
    got = {r.page_id: r.text for r in ht.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert [got[k] for k in range(3)] == ["page 0", "page 1", "page 2"]  # the deep element is on all pages of its host
    assert len(got[9].split("\n")) == 3_000


def test_part_of_a_class_is_no_proof():
    assert text('<article><p class="share price">rose</p><div class="ad">x</div><div class="share-menu social">y</div></article>') == "rose"


def brute_templates(rows, min_pages):
    """(host, subtree) of block elements outside of articles on enough distinct pages, counted in plain Python."""
    on, pages = {}, {}
    for _, url, html in rows:
        host = (url or "").split("/")[2] if url else ""
        pages.setdefault(host, set()).add(html)
        for d in ht.page_outline(html or "")[3]:
            on.setdefault((host, d), set()).add(html)
    return {k for k, v in on.items() if len(v) >= max(min_pages, -(-len(pages[k[0]]) * 5 // 100))}


def test_counts_match_brute_force(spark):
    rows = [(k, f"http://h{k % 3}.example/{k}", f"<div><p>menu {k % 2}</p></div><ul><li>x{k % 5}</li></ul><p>text {k // 2}</p>") for k in range(120)]
    outline = ht.outlines(spark.createDataFrame(rows, "page_id long, url string, html string"))
    got = {(r.host, r.subtree) for r in ht.template_subtrees(outline).where("not main").collect()}
    assert got == brute_templates(rows, ht.MIN_PAGES) and len(got) > 6


def shuffled_bytes(spark):
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    store, empty = sc._jsc.sc().statusStore(), sc._jvm.java.util.ArrayList()
    stages = store.stageList(empty, False, False, sc._gateway.new_array(sc._jvm.double, 0), empty)
    return sum(stages.apply(k).shuffleWriteBytes() for k in range(stages.size()))


def test_texts_are_not_shuffled(spark):
    words = random.Random(7)
    top = "<div><p>Site name</p></div><p>"
    rows = [(k, f"http://h{k % 4}.example/{k}", f"{top}{words.randbytes(20_000).hex()}</p>") for k in range(100)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4).checkpoint()
    before, key = shuffled_bytes(spark), "spark.sql.autoBroadcastJoinThreshold"
    threshold = spark.conf.get(key)
    try:
        spark.conf.set(key, "-1")  # joins as on large tables
        got = {r.page_id: r.text for r in ht.extract_main_text(pages).select("page_id", F.md5("text").alias("text")).collect()}
    finally:
        spark.conf.set(key, threshold)
    assert got == {k: hashlib.md5(html[len(top) : -4].encode()).hexdigest() for k, _, html in rows}
    assert shuffled_bytes(spark) - before < 200_000  # the texts are 4 MB, 2 MB compressed


def test_records_of_several_parts_and_batches(spark):
    words = random.Random(8)
    long = {3: 3_000_000, 4: 700_000, 5: 700_000, 6: 700_000}  # some records start in one part and end in another
    menu = "".join(f"<ul><li>menu {k}</li></ul>" for k in range(8))
    rows = [(k % 50, f"http://h.example/{k}", f"{menu}<p>page {k} {words.randbytes(long.get(k, 10)).hex()}</p>") for k in range(60)]
    rows += [(None, None, None), (70, "http://other.example/", f"{menu}<p>alone</p>"), (71, "http://other.example/", "")]
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    try:
        spark.conf.set(key, "3")  # the subtrees of a page come in several batches
        got = ht.extract_main_text(spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)).collect()
    finally:
        spark.conf.set(key, before)
    alone = "\n".join(f"menu {k}" for k in range(8)) + "\nalone"
    expected = [(i, url, html[len(menu) + 3 : -4]) for i, url, html in rows[:60]] + [(None, None, ""), (70, "http://other.example/", alone), (71, "http://other.example/", "")]
    assert sorted(((r.page_id, r.url, r.text) for r in got), key=str) == sorted(expected, key=str)
