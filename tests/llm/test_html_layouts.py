"""Articles in layouts and under names that the training pages are not made of."""

import pytest

from matchrules.llm import html_extract

LINES = [
    "The council met on Tuesday to discuss the new bridge over the river and its cost to the town.", "Members were divided about the plan, but a vote is expected before the end of the month.",
    "Residents asked for more time. They will be heard next week.",
]
ARTICLE = "<h1>Bridge plan splits council</h1>" + "".join(f"<p>{x}</p>" for x in LINES)
WANT = " ".join(["Bridge plan splits council", *LINES])
NAV = '<nav><ul><li><a href="/">Home</a></li><li><a href="/n">News</a></li></ul></nav>'
FOOT = "<footer>&copy; 2024 Example Press. All rights reserved.</footer>"
AROUND = {
    "nav and footer": f"<html><head><title>t</title></head><body>{NAV}%s{FOOT}</body></html>",
    "named regions": f'<html><body><div id="header"><a href="/">Site</a></div>{NAV}%s<div class="sidebar"><h3>Popular</h3><ul><li><a href=1>One thing</a></li><li><a href=2>Two things</a></li></ul></div>'
    f'<div id="comments"><p>Great read, thank you for writing it up.</p></div>{FOOT}</body></html>',
}


@pytest.mark.parametrize("around", AROUND)
@pytest.mark.parametrize("layout", ["%s", "<div>%s</div>", '<div class="wrap">%s</div>', '<div id="x1">%s</div>', "<div><div>%s</div></div>", "<section>%s</section>", "<center>%s</center>", "<table><tr><td>%s</td></tr></table>", "<main>%s</main>", "<article>%s</article>"])
def test_article_is_found_in_any_layout(around, layout):
    assert html_extract.default_model().extract(AROUND[around] % (layout % ARTICLE)) == WANT


def test_lone_texts():
    m = html_extract.default_model()
    assert m.extract(f"<p>{LINES[0]}</p>") == m.extract(LINES[0]) == LINES[0]
    assert m.extract(f"<html><body>{NAV}<p>{LINES[0]}</p>{FOOT}</body></html>") == LINES[0]
