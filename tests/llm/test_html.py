"""Main text: wrappers, semantic exclusions and hostile pages."""

import random

from derivex.llm import html

ARTICLE = '<!DOCTYPE html><html><head><title>T</title><script>var t="</p>";</script></head><body><nav><ul><li><a href="/x">Menu</a></li></ul></nav><div class="ad">Buy</div><article><h1>Head &amp; {0}</h1><p><b>First {0}<br>line<p>Second&nbsp; {0}</p><aside>side</aside><div class="comments"><p>nice</p></div></article><footer>&copy; x</footer></body></html>'
PLAIN = '<html><body><div class="top">Site name</div><div class="c1"><p>Story {0} told at length with many words that differ.</p><p>More {0}.</p></div><div class="bottom">All rights kept here</div></body></html>'


def test_pages(spark):
    rows = [(i, f"http://a.example/{i}", ARTICLE.format(f"n{i}")) for i in range(6)] + [(10 + i, f"http://b.example/{i}", PLAIN.format(f"s{i}" * 9)) for i in range(6)]
    rows += [(20, None, None), (21, "http://c.example", ""), (22, "http://d.example", "<p>cut <b>short"), (23, "http://d.example/x", "<div>" * 500 + "deep" + "</div>" * 400), (24, "http://e.example", "a < b <!-- x"), (None, "http://e.example", "no id"), (0, "http://a.example/0", ARTICLE.format("n0"))]
    pages = spark.createDataFrame([(*r, "clash", 1) for r in rows], "page_id long, url string, html string, host string, node int")
    got = html.main_text(pages).collect()
    assert len(got) == len(rows)
    text = {r.page_id: r.text for r in got}
    for i in range(6):
        assert text[i] == f"Head & n{i}\n\nFirst n{i} line\n\nSecond n{i}"
        assert text[10 + i] == f"Story {f's{i}' * 9} told at length with many words that differ.\n\nMore {f's{i}' * 9}."
    assert text[20] == text[21] == "" and text[22] == "cut short" and text[23] == "deep" and text[24].startswith("a") and text[None] == "no id"


def test_simple_tree_matching_is_optimal_and_ordered():
    a, _ = html.fold(html.parse("<div><p>1</p><ul><li>a</li></ul><h1>x</h1></div>"))
    b, _ = html.fold(html.parse("<div><h1>x</h1><p>1</p><table></table><ul><li>b</li><li>c</li></ul></div>"))
    pairs = []
    assert html.simple_tree_matching(a, b, pairs) == 5 == len(pairs)


def test_empty(spark):
    assert html.main_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_generated_templates_are_told_from_their_content(spark):
    rnd = random.Random(6)
    word = lambda: "".join(rnd.choice("abcdefghij") for _ in range(6))
    prose = lambda: " ".join(word() for _ in range(rnd.randint(3, 30)))
    rows, want = [], {}
    for host in range(12):
        outer = rnd.choice(["article", "main", 'div class="k1"', "section"])
        # fixed blocks of the template, some inside the content, with labels of their own or those of content
        fixed = {at: (rnd.choice(["p class='q'", "div class='x7'", "h4"]), prose()) for at in rnd.sample(range(6), rnd.randint(1, 3))}
        for page in range(rnd.randint(5, 12)):
            body, blocks = "", []
            for at in range(6):
                if at in fixed:
                    tag, text = fixed[at]
                    body += f"<{tag}>{text}</{tag.split()[0]}>"
                else:
                    for _ in range(rnd.randint(1, 3)):
                        blocks.append(prose())
                        body += f"<p>{blocks[-1]}</p>" if at else f"<h1>{blocks[-1]}</h1>"
            close = outer.split()[0]
            n = len(rows)
            rows.append((n, f"http://h{host}.example/{page}", f"<html><body><div class='z'>Site {host}</div><nav>menu</nav><{outer}>{body}</{close}><div class='z2'>Owned by {host}</div></body></html>"))
            want[n] = "\n\n".join(blocks)
    got = {r.page_id: r.text for r in html.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == want


def test_names_do_not_take_the_article(spark):
    page = "<html><body class='no-sidebar'><div class='sidebar-layout'><article class='post has-sidebar'><h1>Head {0}</h1><div class='content no-share'><p>Text {0}</p></div><div class='share-bar'>Share</div></article><div class='advert'>Buy</div><article><p>Second {0}</p></article></div></body></html>"
    lone = "<html><body><div class='widget'><h1>Only {0}</h1><p>text {0}</p></div></body></html>"
    two = "<html><body><div id='content'><h1>Short {0}</h1><div class='body'><p>{1}</p></div></div></body></html>"
    copies = "<html><body><article><h1>Same</h1><p>copied article</p></article></body></html>"
    rows = [(i, f"http://a.example/{i}", page.format(i)) for i in range(5)] + [(10 + i, f"http://b.example/{i}", lone.format(i)) for i in range(5)]
    rows += [(20 + i, f"http://c.example/{i}", two.format(i, f"long {i} " * 200)) for i in range(5)] + [(30 + i, f"http://d.example/{i}", copies) for i in range(9)] + [(40, "http://d.example/x", page.format("x"))]
    got = {r.page_id: r.text for r in html.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i in range(5):
        assert got[i] == f"Head {i}\n\nText {i}\n\nSecond {i}" and got[10 + i] == f"Only {i}\n\ntext {i}"
        assert got[20 + i] == f"Short {i}\n\n" + f"long {i} " * 199 + f"long {i}"
    assert all(got[30 + i] == "Same\n\ncopied article" for i in range(9)) and got[40] == "Head x\n\nText x\n\nSecond x"
