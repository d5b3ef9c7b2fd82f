"""Class words of the page's layout do not hide the main text."""

import pytest

from stackline.llm import wrapper as w


@pytest.mark.parametrize(
    "page",
    [
        "<html class=no-banner><body class='home has-sidebar'><nav>menu</nav><p>the text</p><div class=sidebar>side</div></body></html>",
        "<body><div id=page class='site no-comments header-fixed'><nav>menu</nav><article><p>the text</p></article><div id=comments><article class=comment>hi</article></div></div></body>",
        "<body><div class=menu>menu</div><main class='content with-sidebar'><p>the text</p></main></body>",
        "<body><div class='content with-sidebar'><p>the <span class='ad-hoc'>text</span></p></div></body>",
        "<body><div class='header'>Site</div><div class='content with-sidebar'><p>the <b class=share>text</b></p></div></body>",
        "<body><form id=all><div class=menu>menu</div><p>the text</p></form></body>",
        "<body><div class='site header-fixed'><nav>menu</nav><p>the text</p><div class=sidebar>side</div></div></body>",
    ],
)
def test_layout_classes(page):
    assert w.Extractor().text(page, None) == "the text"


def test_class_words_still_set_apart():
    assert w.Extractor().text("<body><div class=sidebar>side</div><p>the text</p><div class=share>share</div></body>", None) == "the text"
