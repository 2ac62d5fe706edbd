import html
import json
import random
import re

import pytest

from nestagg.llm import wrappers as W

BOILER = """<!DOCTYPE html><html><head><title>T</title><style>p{x:1}</style><script>var a="<p>no</p>";</script></head><body class="page">
<header class="site-header"><h2>Site</h2></header><nav><ul><li><a href="/a">A</a></li><li><a href='/b'>B</a></li></ul></nav>
<div class="cookie-notice">We use cookies</div><div id="sidebar"><p>Related things</p></div><div class="ad-box ad">Buy %s</div>
<%s><h1>Title &amp; more %s</h1><p>First <b>bold</b> text<br>goes on &lt;here&gt;.<p>Second&nbsp;para with <a href="x">link</a>.</p>
<div class="advert">advert inside</div><form><input name=q><button>Go</button> Subscribe</form><ul><li>one<li>two</ul>
<script>if (a < b) { x("</p>") }</script><aside>aside</aside></%s>
<section id="comments"><p>reader says hi</p></section><footer>&copy; footer %s</footer></body></html>"""
WANT = "Title & more %s\n\nFirst bold text goes on <here>.\n\nSecond para with link.\n\none\n\ntwo"


@pytest.mark.parametrize("region", ["article", "main", 'div class="post-content"', 'div id="content"'])
def test_boilerplate_goes(region):
    page = BOILER % ("x", region, 5, region.split()[0], 9)
    assert W.extract(page) == WANT % 5


@pytest.mark.parametrize("page", [None, "", "<", "<<<>>>", "<p", "plain text", "<div><p>a", "</p></div>", "a < b & c", "<!-- open", "<script>never closed", "<a href='x\">t</a>", "<div>" * 3000 + "x", "&#x41;&bogus;&#999999999;"])
def test_malformed_pages_do_not_fail(page):
    assert isinstance(W.extract(page), str)
    if page == "plain text":
        assert W.extract(page) == page


def test_alignment_makes_optional_and_repeated_groups_and_slots():
    pages = ["<div><h1>a</h1><p>x</p><p>y</p><i>k</i></div><footer>same</footer>", "<div><h1>b</h1><p>z</p></div><span></span><footer>same</footer>", "<div><h1>c</h1><p>z</p><table><tr><td>1</td></tr></table></div><footer>same</footer>"]
    merged = json.loads(W.merge([json.dumps(W.skeleton(W.parse(p))) for p in pages]))
    e = W.expression(merged)
    assert "<h1>TEXT</>" in e and "(<p>TEXT</>)+" in e and "(<table>" in e and '"same"' in e and "|" not in e


def test_alignment_covers_every_page():
    rnd = random.Random(3)
    tags = ["p", "h2", "ul", "table", "section"]

    def page(d=0):
        return "".join(f"<{t}>{page(d + 1) if d < 2 and rnd.random() < 0.5 else rnd.choice('abc')}</{t}>" for t in (rnd.choice(tags) for _ in range(rnd.randrange(1, 5))))

    pages = [page() for _ in range(40)]
    items = json.loads(W.merge([json.dumps(W.skeleton(W.parse(p))) for p in pages]))
    plan = W.Plan(items)

    def paths(n, at=()):
        for k in n.kids:
            if k.tag != "#":
                yield (*at, W._label(k))
                yield from paths(k, (*at, W._label(k)))

    for p in pages:
        assert all(x in plan.keep for x in paths(W.parse(p)))


def test_template_text_outside_a_region_goes(spark):
    rows = [(i, f"http://h.example/{i}", f"<div><div>Welcome to the site</div><p>Story number {i} is here</p><p>and goes on {i * 7}</p></div>") for i in range(9)]
    rows += [(100, None, None), (101, "bad url", "<p>x</p>"), (102, "http://one.example/", "<article><p>same</p></article>"), (102, "http://one.example/", "<article><p>same</p></article>")]
    df = spark.createDataFrame([(*r, "t") for r in rows], "page_id long, url string, html string, text string").repartition(3)
    got = {r.page_id: r.text for r in W.extract_pages(df).collect()}
    assert got[3] == "Story number 3 is here\n\nand goes on 21" and got[100] == "" and got[101] == "x" and got[102] == "same"
    assert W.extract_pages(df).count() == len(rows)
    joined = W.extract_pages(df, broadcast_bytes=-1)
    assert "SortMergeJoin" in joined._jdf.queryExecution().executedPlan().toString()
    assert {r.page_id: r.text for r in joined.collect()} == got
    assert W.extract_pages(df.limit(0)).count() == 0


def test_given_pages(spark):
    d = "/root/testdata/sf0.01"
    pages = {r.page_id: r.html for r in spark.read.parquet(f"{d}/pages.parquet").collect()}
    for r in W.op2_wrappers(spark, d).collect():
        body = re.search(r"<article>(.*?)</article>", pages[r.page_id], re.S).group(1)
        parts = [re.sub(r"\s+", " ", html.unescape(re.sub(r"</?b>", "", x).replace("<br>", " "))).strip() for x in re.split(r"</?(?:p|h1)>", body)]
        assert r.text == "\n\n".join(x for x in parts if x) and r.n_chars == len(r.text)


def merged_plan(pages):
    return W.Plan(json.loads(W.merge([json.dumps(W.skeleton(W.parse(p))) for p in pages])))


def test_copies_of_a_page_are_no_template():
    page = "<div class=x><h1>Title</h1><p>Short text.</p></div>"
    assert W.extract(page, plan=merged_plan([page] * 4)) == "Title\n\nShort text."
    legal = "All rights stay with us and nobody else. " * 8
    pages = [f"<div><p>Story {i} of many</p><h2>Sub</h2><div>{legal}</div></div>" for i in range(4)]
    assert W.extract(pages[1], plan=merged_plan(pages)) == "Story 1 of many\n\nSub"


def test_template_text_inside_a_region_goes():
    pages = [f"<article><h1>Head</h1><p>Story {i}</p><div class=zz>Join our list today</div><p>ends {i * 7}</p></article>" for i in range(4)]
    assert W.extract(pages[2], plan=merged_plan(pages)) == "Head\n\nStory 2\n\nends 14"
    same = [f"<article><p>One text</p></article><b>{i}</b>" for i in range(4)]
    assert W.extract(same[0], plan=merged_plan(same)) == "One text"


def test_all_regions_and_their_headings_stay():
    assert W.extract("<article><p>first one</p></article><p>x</p><article><p>second, longer one</p></article>") == "first one\n\nsecond, longer one"
    assert W.extract("<main><h1>Title</h1><article><p>body</p></article></main>") == "Title\n\nbody"
    assert W.extract("<div><div class=post-title>Title</div><div class=post-body><p>long body</p></div></div>") == "Title\n\nlong body"
    assert W.extract("<body><h1>Title</h1><article><h2>Sub</h2>body</article></body>") == "Title\n\nSub\n\nbody"


def length_of_common(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(row[j + 1], new[j]))
        row = new
    return row[-1]


@pytest.mark.parametrize("held", [1, 200, 1 << 28])
def test_common_subsequences(monkeypatch, held):
    monkeypatch.setattr(W, "HELD_BITS", held)
    rnd = random.Random(held)
    for _ in range(150):
        a, b = ([rnd.choice("abcd") for _ in range(rnd.randrange(0, 40))] for _ in range(2))
        got = W.common(a, b)
        assert all(a[i] == b[j] for i, j in got) and len(got) == length_of_common(a, b)
        assert all(x[0] < y[0] and x[1] < y[1] for x, y in zip(got, got[1:]))


def test_wrappers_survive_being_written():
    items = W.skeleton(W.parse(BOILER % ("x", "article", 5, "article", 9)))
    assert W.load(W.dump(items)) == items and W.load(W.dump([])) == []


def aligned_plan(pages):
    W._deep()
    now = None
    for p in pages:
        one = W.skeleton(W.parse(p))
        now = one if now is None else W.align(now, W.load(W.dump(one)))
    return W.Plan(now)


def test_very_deep_and_very_long_pages():
    import time

    rnd = random.Random(2)
    began = time.time()
    deep = ["<div>" * 5000 + f"<nav>menu</nav><p>story {i}</p>" + "</div>" * 5000 for i in range(4)]
    plan = aligned_plan(deep)
    assert [W.extract(p, plan=plan) for p in deep] == [f"story {i}" for i in range(4)] and W.extract(deep[0]) == "story 0"
    long = ["<article>" + "".join(f"<{t}>{t} {i} {k}</{t}>" for k, t in enumerate(rnd.choice(("p", "h2", "ul", "table", "blockquote")) for _ in range(10_000))) + "</article>" for i in range(3)]
    plan = aligned_plan(long)
    assert all(W.extract(p, plan=plan).count("\n\n") == 9_999 for p in long)
    assert time.time() - began < 60


def stripped(page):
    """The page without any word that says what an element is for."""
    return re.sub(r' class="[^"]*"', "", re.sub(r"<(/?)(?:nav|article|footer)\b[^>]*>", r"<\1div>", page))


def test_slots_and_groups_find_the_article_without_cue_words(spark):
    d = "/root/testdata/sf0.01"
    rows = spark.read.parquet(f"{d}/pages.parquet")
    want = {r.page_id: r.text for r in W.extract_pages(rows).collect()}
    bare = spark.createDataFrame([(r.page_id, r.url, stripped(r.html)) for r in rows.collect()], "page_id long, url string, html string")
    got = {r.page_id: r.text for r in W.extract_pages(bare).collect()}
    assert got == want
    alone = sum(W.extract(r.html) == want[r.page_id] for r in bare.collect())
    assert alone < len(want)


def test_a_short_article_beside_a_long_notice_needs_the_host():
    notice = "We and our partners keep all rights to what you read here. " * 6
    pages = [f"<body><div><a href=/>Home</a> <a href=/{i}>Next</a></div><div><h1>Day {i}</h1><p>Rain came {i * 7} times.</p></div><div><p>{notice}</p></div></body>" for i in range(5)]
    plan = merged_plan(pages)
    assert [W.extract(p, plan=plan) for p in pages] == [f"Day {i}\n\nRain came {i * 7} times." for i in range(5)]
    assert all(notice.strip() in W.extract(p) for p in pages)


def test_words_choose_only_where_slots_do_not_tell():
    page = "<body><div class=post><p>A teaser {i}</p></div><div><h2>On {i}</h2>" + "".join(f"<p>A long report of day {{i}} part {k} and all that came of it.</p>" for k in range(6)) + "</div></body>"
    pages = [page.replace("{i}", str(i)) for i in range(5)]
    assert merged_plan(pages).data.label == "div:headed"
    assert W.extract(pages[1], plan=merged_plan(pages)).startswith("On 1\n\nA long report of day 1 part 0")
