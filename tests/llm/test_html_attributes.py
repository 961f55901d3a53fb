"""Only the attribute hidden hides an element; formulas and buttons are left to the model."""

import pytest

from matchrules.llm import html_extract

NOT_HIDDEN = ['style="overflow:hidden"', 'aria-hidden="false"', 'title="a hidden gem"', 'data-state="hidden"', "data-hidden", "data-x='hidden'", "style=overflow:hidden"]


@pytest.mark.parametrize("attribute", NOT_HIDDEN)
def test_other_attributes_hide_nothing(attribute):
    page = "<html><body><nav><a href=1>Home</a></nav><div class='cookie-notice'>We use cookies.</div><article%s><h1>Head</h1><p>One and two three four.</p><p>Five, six.</article><footer>&copy; x</footer></body></html>"
    assert not html_extract._attributes(f" {attribute}>")[2]
    assert html_extract.default_model().extract(page % f" {attribute}") == html_extract.default_model().extract(page % "") == "Head One and two three four. Five, six."


@pytest.mark.parametrize("attribute", ["hidden", "HIDDEN", 'hidden=""', "hidden=until-found", 'class="a" hidden', "class=a hidden/"])
def test_hidden_hides(attribute):
    assert html_extract._attributes(f" {attribute}>")[2]
    assert "secret" not in html_extract.default_model().extract(f"<article><p>One, two and three.</p><p {attribute}>secret</p></article>")


def test_names_are_whole_names():
    assert html_extract._attributes(' data-id="comments" class="Post body" aria-label=\'Main text\' data-main="1">') == (("body", "main", "post", "text"), 1, False)


def test_formula_and_button_text_is_seen():
    tree = html_extract.parse("<article><p>Let <math><mi>x</mi><mo>=</mo><mn>1</mn><annotation>x=1</annotation></math> hold.</p><button>Press</button></article>")
    assert [t for t in tree.text if t] == ["Let x=1 hold.", "Press"]
