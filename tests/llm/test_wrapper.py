import html
import random
import re
import time

import pytest

from countgrove.llm import wrapper as wr

NONE = wr.Wrapper(None, [])


def test_regions():
    page = '<body><div id="header">Site</div><div class="cookie-notice">We use cookies</div><div id="content"><div class="article-header"><h1>T &amp; x</h1></div><p>Hello <b>big</b>\n world<br>next&nbsp;one<p>second <a href=x>link</a><ul><li>a<li>b</ul><div class="share-buttons">Share</div></div><div id="sidebar"><p>side</p></div><section id="comments"><p>c1</p></section><form><input>Sub</form><footer>f</footer>'
    assert wr.extract(page, NONE) == "T & x\nHello big world next one\nsecond link\na\nb"
    page = '<nav>n</nav><article><header><h1>Title</h1></header><p>para &lt;x&gt; &#233; &copy</p><aside>as</aside><section class="comments"><p>no</p></section><pre>a\n  b</pre><table><tr><td>1<td>2<tr><td>3</table></article><p>out</p><!-- c --><script>if(a<b){"</p>"}'
    assert wr.extract(page, NONE) == "Title\npara <x> é ©\na b\n1\n2\n3"


def test_odd_markup():
    assert wr.extract(None, NONE) == wr.extract("", NONE) == wr.extract("<p", NONE) == ""
    assert wr.extract("plain text", NONE) == "plain text"
    assert wr.extract("<div>" * 5000 + "x" + "</div>" * 5000, NONE) == "x"
    deep = wr.Wrapper(wr.skeleton(wr.parse("<div>" * 3000 + "x")), [(1, 1)])
    assert wr.extract("<div>" * 3000 + "y", deep) == "y"


def test_simple_tree_matching():
    a, b = wr.parse("<div><p>1</p><ul><li>2</li></ul><p>3</p></div>"), wr.parse("<div><ul><li>2</li><li>4</li></ul><p>3</p></div>")
    wr.numbered(a), wr.numbered(b)
    pairs = []
    # root, div, ul, li and its run, p and its run
    assert wr.match(a, b, pairs) == 7 == len(pairs)
    assert wr.match(a, a) == len(wr.numbered(a))


def greatest(a, b):
    """By the definition, trying all pairs."""
    if a.tag != b.tag:
        return 0
    score = [[0] * (len(b.nodes) + 1) for _ in range(len(a.nodes) + 1)]
    for i, p in enumerate(a.nodes, 1):
        for j, q in enumerate(b.nodes, 1):
            score[i][j] = max(score[i - 1][j], score[i][j - 1], score[i - 1][j - 1] + greatest(p, q))
    return 1 + score[-1][-1]


@pytest.mark.parametrize("cells", [wr.WHOLE_MATRIX, 1])
def test_matching_is_greatest(monkeypatch, cells):
    monkeypatch.setattr(wr, "WHOLE_MATRIX", cells)
    rng = random.Random(4)

    def tree(depth):
        return "".join(rng.choice([f"<div>{tree(depth - 1)}</div>", f"<section>{tree(depth - 1)}</section>", "<p>x</p>", "<ul><li>y</li></ul>"]) if depth else "z" for _ in range(rng.randrange(1, 4)))

    for _ in range(200):
        a, b = wr.parse(tree(3)), wr.parse(tree(3))
        wr.numbered(a), wr.numbered(b)
        pairs = []
        assert wr.match(a, b, pairs) == greatest(a, b) == len(pairs)


def test_template_of_a_host(spark):
    def page(i):
        return f"<body><div><p>Welcome to this site, friend</p></div><div><p>Body number {i} with words of its own</p><p>More of {i}</p></div><div><p>All rights and so on</p></div></body>"

    rows = [(i, f"http://a.example/{i}", page(i), "x") for i in range(8)] + [(100, "http://b.example/", "<p>alone</p>", "x"), (101, None, None, None), (102, "", "", None), (0, "http://a.example/0", page(0), "x")]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string, text string")
    for most in (wr.MOST_BYTES, 0):
        out = {r["page_id"]: r for r in wr.main_texts(df, most_bytes=most).collect()}
        assert out[3]["text"] == "Body number 3 with words of its own\nMore of 3" and out[3]["n_chars"] == len(out[3]["text"])
        assert out[100]["text"] == "alone" and out[101]["text"] == out[102]["text"] == "" and out[101]["n_chars"] == 0
    assert wr.main_texts(df.limit(0)).count() == 0


def test_given_pages(spark, data):
    """On the given pages the article is marked: its blocks, taken apart by other means."""
    pages = spark.read.parquet(f"{data}/pages.parquet")
    got = {r["page_id"]: r["text"] for r in wr.main_texts(pages).collect()}
    for r in pages.collect():
        m = re.search(r"<article>(.*?)(</article>|<footer|\Z)", r["html"], re.S)
        parts = re.split(r"</?(?:h1|p|div|li)\b[^>]*>", m[1])
        clean = [" ".join(html.unescape(re.sub(r"<[^>]*(>|\Z)", " ", re.sub(r"</?b>", "", p))).split()) for p in parts]
        assert got[r["page_id"]] == "\n".join(c for c in clean if c)


def _texts(spark, pages, **more):
    df = spark.createDataFrame([(i, f"http://h.example/{i}", p) for i, p in enumerate(pages)], "page_id bigint, url string, html string")
    return [r["text"] for r in wr.main_texts(df, **more).orderBy("page_id").collect()]


def test_copies_are_no_template(spark):
    """Six copies of 20 paragraphs among twelve pages of 14: a longer text's last paragraphs are met by the copies alone."""
    own = [[f"page {i} paragraph {j} in words" for j in range(14)] for i in range(12)]
    same = [f"the copied paragraph {j} in words" for j in range(20)]
    for mark in ("article", "div"):
        pages = [f"<body><div>Welcome, friend</div><{mark}>{''.join(f'<p>{x}</p>' for x in t)}</{mark}></body>" for t in [same] * 6 + own]
        for most in (wr.MOST_BYTES, 0):
            assert _texts(spark, pages, most_bytes=most, most_copies=most) == ["\n".join(t) for t in [same] * 6 + own]
    assert _texts(spark, [pages[0]] * 9) == ["Welcome, friend\n" + "\n".join(same)] * 9  # one content shows no template


def test_layouts_and_odd_pages_of_a_host(spark):
    def a(i):
        return f"<body><div><p>Welcome to this site, friend</p></div><div><p>First kind {i} with words of its own</p></div><div><p>All rights and so on</p></div></body>"

    def b(i):
        return f"<body><table><tr><td>Top of the other kind</td></tr></table><section><p>Second kind {i} in its own words</p><p>More {i}</p></section><section><div>Bottom of the other kind</div></section></body>"

    pages = [a(i) for i in range(12)] + [b(i) for i in range(7)] + ["<body><p>Not found", a(50)[:70]]
    out = _texts(spark, pages)
    assert out[:12] == [f"First kind {i} with words of its own" for i in range(12)]
    assert out[12:19] == [f"Second kind {i} in its own words\nMore {i}" for i in range(7)]
    assert out[19] == "Not found"


def unmarked(page):
    """The page with every mark of its regions taken away: all regions are nameless div elements."""
    return re.sub(r"<(/?)(?:article|nav|footer|header|aside|section)\b[^>]*>", r"<\1div>", re.sub(r" class=\"[^\"]*\"", "", page))


def test_induction_without_marks(spark, data):
    """With no word list and no marks, alignment alone finds the article on hosts of enough pages; without a wrapper it does not."""
    pages = spark.read.parquet(f"{data.replace('0.001', '0.01')}/pages.parquet")
    want = {r["page_id"]: r["text"] for r in wr.main_texts(pages).collect()}
    rows = [(r["page_id"], r["url"], unmarked(r["html"])) for r in pages.collect()]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    hosts = {r["host"]: r["n"] for r in df.groupBy(wr.host_of("url").alias("host")).count().withColumnRenamed("count", "n").collect()}
    host = {r["page_id"]: r["host"] for r in df.select("page_id", wr.host_of("url").alias("host")).collect()}
    for most in (wr.MOST_BYTES, 0):
        got = {r["page_id"]: r["text"] for r in wr.main_texts(df, words=frozenset(), most_bytes=most).collect()}
        of_enough = [i for i in got if hosts[host[i]] >= 2 * wr.LEAST_PAGES]
        assert len(of_enough) > 50 and all(got[i] == want[i] for i in of_enough)
    assert not any(wr.extract(page, NONE, frozenset()) == want[i] for i, _, page in rows if want[i])


def test_given_pages_without_words(spark, data):
    pages = spark.read.parquet(f"{data}/pages.parquet")
    want = {r["page_id"]: r["text"] for r in wr.main_texts(pages).collect()}
    assert {r["page_id"]: r["text"] for r in wr.main_texts(pages, words=frozenset()).collect()} == want


def test_letters_that_grow_in_lower_case():
    page = f"<article><p>{'İ' * 40}</p><script>x</SCRIPT><p>next</p><svg><p>last</p></article>"
    assert wr.extract(page, NONE) == "İ" * 40 + "\nnext\nlast"


def test_stray_quotes():
    assert wr.extract("<p class=x'>one</p><p title=\"a>b\" id='c>d'>two</p><p a=\"b\"\">it's three</p>", NONE) == "one\ntwo\nit's three"


def test_class_words_never_act_on_text_nor_within_the_article():
    page = '<article><h1>T</h1><p class="share-price">up</p><div class="discussion"><p>of results</p></div><ul class="related-work"><li>a</li></ul><p class="legal-note">b</p><div class="comments"><p>no</p></div><div class="ad">no</div></article>'
    assert wr.extract(page, NONE) == "T\nup\nof results\na\nb"
    assert wr.extract("<body><div><p>one</p><p><a href=x>all link</a></p><p>three of them, longer</p></div><ul><li><a>Home</a></li><li><a>News</a></li></ul></body>", NONE) == "one\nall link\nthree of them, longer"


def test_long_rows_of_unequal_children():
    a, b = (wr.parse("<table>" + "".join(f"<tr>{'<td>x</td>' * ((i * k) % 7 + 1)}</tr>" for i in range(4000)) + "</table>") for k in (1, 3))
    wr.numbered(a), wr.numbered(b)
    start, pairs = time.time(), []
    assert wr.match(a, b, pairs) == len(pairs)
    assert time.time() - start < 20


def test_region_keeps_the_headline_and_skips_the_menu(spark):
    def page(i):
        head = f"<div><ul>{''.join(f'<li><a>go {i} {j}</a></li>' for j in range(i % 4 + 2))}</ul></div><div><p>short note {i}</p></div>"
        return f"<body>{head}<div><h1>Title of {i}</h1><div><p>{f'words of page {i} ' * 20}</p></div></div><div>made for {i}</div></body>"

    out = _texts(spark, [page(i) for i in range(9)])
    assert out == [f"Title of {i}\n{(f'words of page {i} ' * 20).strip()}" for i in range(9)]
