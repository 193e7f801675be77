"""What a browser shows and what it hides."""

import pytest

from chronofrag.llm.html_text import render


@pytest.mark.parametrize(
    "page",
    [
        '<div title="A hidden cost explained">yes</div>', '<a aria-label="show hidden files">yes</a>', "<p data-x='a hidden b' title=hidden>yes</p>",
        '<div style="overflow: hidden !important">yes</div>', '<div title="style=display:none">yes</div>', '<div data-style="display:none">yes</div>',
        '<div style="/* display:none; */ color: red">yes</div>', '<div style="display:none; display:block">yes</div>', '<div hidden style="display:block">yes</div>',
        '<div style="--visibility: hidden; border-display: none">yes</div>', "<dialog open>yes</dialog>", "<textarea>yes</textarea>", "<select><option>yes</select>",
        "<svg><title>no</title><desc>no</desc><defs><text>no</text></defs>no<g><text>yes</text></g></svg>", "<svg><style/><text>yes</text></svg>",
    ],
)
def test_shown(page):
    assert render(page) == "yes"


@pytest.mark.parametrize(
    "tag",
    [
        "div hidden", "div HIDDEN=''", "div class=a/b hidden", "div title='x' hidden=until-found", "div style='DISPLAY : NONE'", "div style='display:none!important;display:block'",
        'div title="a" style="color:red;visibility:collapse"', "div style=display:none", "dialog", "dialog title=open", "div hidden title='style=\"display:block\"'",
    ],
)
def test_hidden(tag):
    assert render(f"<{tag}>no<b>no</b></{tag.split()[0]}>yes") == "yes"


def test_form_fields_and_drawings():
    assert render("Pick <select><option>A<option value=2>B &amp; C<optgroup label=More><option label=D></select>now") == "Pick A B & C More D now"
    assert render("<p>Note:<textarea rows=3>\n a &lt;b&gt;\n  c</textarea>end") == "Note:  a <b>\n  c end"
    assert render("a<dialog open><p>b</dialog>c") == "a\n\nb\n\nc"
    assert render("x<svg><text>one</text><text>two <tspan>three</tspan></text><foreignObject><p>four</p></foreignObject></svg>y") == "x one two three\n\nfour\n\ny"
    assert render("<pre>a\n<svg><path d='M0'/></svg>  b</pre>") == "a\n  b"
