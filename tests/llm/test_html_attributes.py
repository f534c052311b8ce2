"""Only an element's own attributes say that it is hidden or boiler-plate."""

import pytest

from keyweave.llm.html_main_text import main_text

KEPT = ['<p title="The hidden cost">{}</p>', '<p><a href="/hidden-gems">{}</a> and more words, many of them, of the article itself</p>', '<div data-id="search"><p>{}</p></div>', '<p data-state="hidden">{}</p>', "<p data-class='nav' class=lead>{}</p>", '<p data-hidden="x">{}</p>', '<p aria-label="style=display:none">{}</p>']
GONE = ["<p hidden>{}</p>", '<p HIDDEN="">{}</p>', '<p aria-hidden="true">{}</p>', '<div id="search">{}</div>', "<div role=navigation>{}</div>", '<p title="x" style="display : none">{}</p>', '<div data-x="1" class="big sidebar">{}</div>']
REST = "<p>A paragraph of the article, with commas, and with enough words to count as one, so that it is the best.</p>"


@pytest.mark.parametrize("page", KEPT)
def test_names_inside_values_do_not_count(page):
    assert "Some words here" in main_text(f"<body><article>{REST}{page.format('Some words here')}{REST}</article></body>")


@pytest.mark.parametrize("page", GONE)
def test_own_names_do(page):
    text = main_text(f"<body><article>{REST}{page.format('Some words here')}{REST}</article></body>")
    assert "Some words here" not in text and text.count("A paragraph") == 2
