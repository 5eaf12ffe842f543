"""Differencing against the nearest page decides, also where a page marks its article."""

from divsearch.llm import html_text


def page(word: str) -> html_text.Page:
    body = "".join(f"<p>{word} {i} stays here</p>" for i in range(9))
    return html_text.Page(html_text.parse_lines(f"<main><div>By staff</div>{body}<div>Read on</div></main>"))


def test_the_nearest_page_that_is_no_version_decides():
    one, two, three = page("this"), page("that"), page("other")
    own = [f"this {i} stays here" for i in range(9)]
    assert html_text.main_text(one, [(9, page("this")), (3, two)], [(3, three)]).split("\n\n") == own
    assert html_text.main_text(one, [(3, two)], [(9, page("this")), (3, three)]).split("\n\n") == own
    # no page, or only a version of the nearest one, on the other side
    for after in ([], [(2, page("that"))]):
        assert html_text.main_text(one, [(3, two)], after).split("\n\n") == ["By staff", *own, "Read on"]
