"""HTML pages as trees of elements, by a table function."""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Elements without content.
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())


class _Tree(HTMLParser):
    def __init__(self) -> None:
        super().__init__()
        self.rows: list[tuple[int, int, str, str | None]] = []
        self.open: list[tuple[int, str]] = []

    def handle_starttag(self, tag, attrs):
        at = len(self.rows) + 1
        self.rows.append((at, self.open[-1][0] if self.open else 0, tag, dict(attrs).get("href")))
        if tag not in VOID:
            self.open.append((at, tag))

    def handle_endtag(self, tag):
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i][1] == tag:
                del self.open[i:]
                break


def html_tree(html: str | None) -> Iterator[tuple[int, int, str, str | None]]:
    """(element, parent element or 0, tag, href) of one page; a null page has none."""
    t = _Tree()
    t.feed(html or "")
    t.close()
    yield from t.rows


def dom(pages: DataFrame) -> DataFrame:
    """``page_id, element, parent, tag, href`` of all pages."""
    class HtmlTree:
        def eval(self, html):
            yield from html_tree(html)

    made = F.udtf(HtmlTree, returnType="element int, parent int, tag string, href string")
    pages.sparkSession.udtf.register("html_tree", made)
    pages.select("page_id", "html").createOrReplaceTempView("gs_pages")
    return pages.sparkSession.sql("SELECT page_id, t.* FROM gs_pages, LATERAL html_tree(html) t")
