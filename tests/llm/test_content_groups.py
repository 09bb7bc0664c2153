"""Main text in several groups of the content key."""

from cellshift.llm import html_wrapper as H

PARTS = '<body><nav>Home</nav><div class="content"><p>Short part {n}.</p></div><div class="advert"><p>Buy</p></div><div class="content"><p>A much longer second part {n}.</p><div class="content"><p>Inner {n}.</p></div></div></body>'
WANT = "Short part 1.\nA much longer second part 1.\nInner 1."


def test_all_content_groups_are_joined_in_page_order():
    assert H.extract(PARTS.format(n=1), None) == WANT
    assert H.extract(PARTS.format(n=1), H.summary(H.infer([PARTS.format(n=i) for i in range(4)]), 4)) == WANT
    articles = "<body>" + "".join(f"<article><h2>Head {i}</h2><p>Text {i}</p></article>" for i in range(3)) + '<aside><article>no</article></aside></body>'
    assert H.extract(articles, None) == "\n".join(f"Head {i}\nText {i}" for i in range(3))
