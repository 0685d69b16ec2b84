"""Parts of an article that were lost on pages without an article element, and link lists inside an article."""

import time

import pytest

from focalrules.llm import html_density

LONG = "<p>" + "Long readable words of an article about things and more. " * 6 + "</p>"
LINKS = "<ul>" + "".join(f"<li><a href={i}>source number {i}</a></li>" for i in range(4)) + "</ul>"


def test_a_dense_leaf_beside_the_best_part_is_kept():
    lines = html_density.main_text(f"<body><div>{LONG * 6}</div><p>{'Closing words of the same article. ' * 17}</p></body>").split("\n")
    assert len(lines) == 7 and lines[6].startswith("Closing words")


def test_a_list_of_sources_in_an_article_is_kept():
    lines = html_density.main_text(f"<body><ul><a href=1>a</a><a href=2>b</a><a href=3>c</a></ul><article>{LONG * 2}{LINKS}</article></body>").split("\n")
    assert lines[2:] == [f"source number {i}" for i in range(4)] and len(lines) == 6


def test_a_menu_of_a_whole_page_is_left_out():
    lines = html_density.main_text(f"<body>{LINKS}<div>{LONG * 6}</div><p>{'Closing words of the same article. ' * 17}</p></body>").split("\n")
    assert len(lines) == 7 and not any("source" in x for x in lines)


PLAIN = f"<body><div><div><a href=1>Home</a></div><div><a href=2>All news</a></div><div><a href=3>Contact</a></div></div><div><div>{LONG * 3}</div><div><span>Print</span> <span>Share</span></div><div>{LONG * 2}</div></div><div><div>© us</div><div><a href=4>terms</a></div></div></body>"


def test_densities_alone_find_the_article_of_a_page_without_marks():
    assert html_density.main_text(PLAIN).split("\n") == [LONG[3:-4].strip()] * 5


def test_without_densities_nothing_is_left_out(monkeypatch):
    measure = html_density._measure

    def flat(root, marks):
        order = measure(root, marks)
        for node in order:
            node.density = node.total = 0.0
        return order

    monkeypatch.setattr(html_density, "_measure", flat)
    lines = html_density.main_text(PLAIN).split("\n")
    assert "Print Share" in lines and "© us" in lines and "terms" in lines


def test_marks_that_hold_the_whole_page_are_passed_over():
    assert html_density.main_text(f"<body><div class='sidebar-wrap'>{LONG * 4}</div></body>").split("\n") == [LONG[3:-4].strip()] * 4


@pytest.mark.parametrize("part", ["<a", "<a ", "<a='", '<a="', "<div>", "<b>", "<p><b>", "</i>", "<li>", "<table><tr><td>", "<i><div><b></i>", "<!--", "<script>", "<ul><li><div>", "&", "<"])
def test_work_is_linear_in_malformed_pages(part):
    began = time.perf_counter()
    html_density.main_text(part * 100_000)
    assert time.perf_counter() - began < 10


def test_an_empty_table_and_clashing_names(spark):
    pages = spark.createDataFrame([], "page_id long, url string, html string, text string, id int, n_chars int")
    found = html_density.extract_text(pages)
    assert found.columns == ["page_id", "url", "text", "n_chars"] and found.count() == 0
