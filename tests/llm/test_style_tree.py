"""The style tree against a plain version, pages with and without it, and hostile markup."""

import math
import time
from collections import Counter, defaultdict

import pytest

from twotier.llm import html


def site(n, host="h.example"):
    """Pages whose furniture no list of names knows: a bar of changing links, a box of changing length, a constant foot."""
    rows = []
    for i in range(n):
        links = "".join(f"<li><a href=x>{'abcdef'[(i + k) % 6]}{i}</a></li>" for k in range(5 + i % 2))
        body = "".join(f"<p>Paragraph {k} of page {i} {'with words ' * (1 + (i * 7 + k * 3) % 23)}</p>" for k in range(1 + (i * 5) % 9))
        rows.append((i, f"http://{host}/{i}", f"<html><body><div class=top><ul>{links}</ul></div><div class=story><h1>Title {i}</h1>{body}</div><div class=bottom>Same foot</div></body></html>"))
    return rows


def plain_importance(pages, least):
    """Importance by recursion over a tree in memory."""
    seen = defaultdict(list)
    parents = {}
    for text in pages:
        for path, parent, _, content, style, _ in html.Page(text, learn=True).nodes:
            seen[path].append((content, style))
            parents[path] = parent
    judged = {p: x for p, x in seen.items() if len(x) >= least}

    def entropy(values):
        m = len(values)
        return -sum(c / m * math.log(c / m) for c in Counter(values).values()) / math.log(m)

    def value(p):
        below = [c for c in judged if parents[c] == p]
        content, style = entropy([c for c, _ in judged[p]]), entropy([s for _, s in judged[p]])
        if not below:
            return html.CONTENT * content + (1 - html.CONTENT) * style
        left = html.GAMMA ** len({s for _, s in judged[p]})
        total = sum(len(judged[c]) for c in below)
        return (1 - left) * style + left * sum(len(judged[c]) / total * value(c) for c in below)

    return {p: value(p) for p in judged}


@pytest.fixture(scope="module")
def pages(spark):
    return spark.createDataFrame(site(40), "page_id long, url string, html string")


def test_importance_is_that_of_a_plain_tree(pages):
    found = {r["path"]: r["importance"] for r in html.importance(html.node_counts(pages)).collect()}
    want = plain_importance([h for _, _, h in site(40)], html.LEAST_PAGES)
    assert found.keys() == want.keys() and len(found) >= 5
    assert all(abs(found[p] - want[p]) < 1e-9 for p in want)


def test_pages_change_without_the_tree(spark, pages):
    texts = {r["page_id"]: r["text"] for r in html.extract(pages).collect()}
    none = spark.createDataFrame([], "host string, furniture array<long>, kept array<long>")
    without = {r["page_id"]: r["text"] for r in html.extract(pages, none).collect()}
    for i in texts:
        assert texts[i].startswith(f"Title {i}\nParagraph 0 of page {i}") and "Same foot" not in texts[i]
        assert "Same foot" in without[i] and without[i] != texts[i]


def test_names_decide_where_too_few_pages_show_a_node(spark):
    rows = [(1, "http://few/1", "<div class=sidebar>Links</div><div>Text</div>"), (2, "http://few/2", None)]
    found = {r["page_id"]: r["text"] for r in html.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert found == {1: "Text", 2: ""}


def test_more_children_than_any_limit():
    one, two = ("<div class=x>" + "<p>a</p>" * n + "</div>" for n in (100, 101))
    styles = [next(style for path, *_, style, _ in html.Page(h, learn=True).nodes if path == html.hash_text("0>div.x")) for h in (one, two)]
    assert styles[0] != styles[1]


@pytest.mark.parametrize("piece", ['<a "', '<a ">', "<a x='>", "<!", "<b>", "<div>", "</p>", "<", "<!--", "class ", "<ul><li>"])
def test_hostile_markup_takes_linear_time(piece):
    def seconds(n):
        at = time.time()
        html.Page(piece * (n // len(piece)), learn=True).main_text()
        return time.time() - at

    seconds(1000)
    small, large = seconds(50_000), seconds(500_000)
    assert large < 40 * small + 0.5  # a quadratic parser takes a hundred times as long
