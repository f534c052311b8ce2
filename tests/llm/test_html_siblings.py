"""Parts of an article beside its best container stay."""

from keyweave.llm.html_main_text import main_text

PARAGRAPHS = [f"Paragraph {i}, " + "with words, " * 5 + "and more words " * 22 for i in range(10)]
BEST = "<div>" + "".join(f"<p>{p}</p>" for p in PARAGRAPHS) + "</div>"
BESIDE = "Loose <b>text</b> with <a href=x>a</a> link.<p>Short end.</p><ul><li>item</ul><table><tr><td>cell</table><h4>Small head</h4><dl><dt>term<dd>sense</dl><section><p>Brief.</p></section>"
WANT = ["Loose text with a link.", "Short end.", "item", "cell", "Small head", "term", "sense", "Brief."]
LINKS = "<div><a href=a>one page</a> <a href=b>another page</a></div>"


def lines(page):
    return main_text(page).split("\n")


def test_article_is_whole():
    body = [p.strip() for p in PARAGRAPHS]
    assert lines(f"<body><article>{BEST}{BESIDE}</article></body>") == body + WANT
    assert lines(f"<body><main>Before<div>{BEST}</div>{BESIDE}</main><footer>foot</footer></body>") == ["Before"] + body + WANT


def test_siblings_without_an_article():
    body = [p.strip() for p in PARAGRAPHS]
    assert lines(f"<body>{LINKS}<div>Start{BEST}{BESIDE}{LINKS}<nav>menu</nav></div></body>") == ["Start"] + body + WANT
