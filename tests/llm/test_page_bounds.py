"""Bounds of the main text come from the scan, not from the page's own mark."""

from spatial_anon.llm import html_content

LINKS = "<div><ul>" + "".join(f'<li><a href="/{i}">link {i}</a></li>' for i in range(12)) + "</ul></div>"


def words(name, n=40):
    return " ".join(f"{name}{i}" for i in range(n))


def page(body):
    return f"<html><body>{LINKS}{body}{LINKS}</body></html>"


def paragraphs(*names):
    return "".join(f"<p>{words(n)}</p>" for n in names)


def test_same_text_without_the_mark():
    weights = html_content.train([page(f"<article>{paragraphs('a', 'b', 'c')}</article>")] * 20)
    want = " ".join(words(n) for n in "xyz")
    for opening, closing in (("<article>", "</article>"), ("", ""), ("<div>", "</div>")):
        assert html_content.main_text(page(opening + paragraphs("x", "y", "z") + closing), weights) == want
    # The mark around a small part, or all of the page, does not set the bounds.
    assert html_content.main_text(page(f"{paragraphs('x')}<article>{paragraphs('y')}</article>{paragraphs('z')}"), weights) == want
    assert html_content.main_text(f"<main>{page(paragraphs('x', 'y', 'z'))}</main>", weights) == want


def test_article_dealt_over_several_elements():
    weights = html_content.train([page(f"<article>{paragraphs('a', 'b', 'c')}</article>")] * 20)
    split = "".join(f"<article>{paragraphs(n)}</article>" for n in "xyz")
    assert html_content.main_text(page(split), weights) == " ".join(words(n) for n in "xyz")
