"""Expressions of hosts come from all their pages."""

import json

import pytest

from sigrules.llm import html_extraction as hx


NOTICE = "<p>Prices in local units.</p>"


def pages(n, late):
    """``late`` of n pages have a notice that others lack."""
    for k in range(n):
        yield (k, f"http://a.example/{k}", f"<html><body><div class=top>Our site</div><div class=c><p>story {k} is about {k * k}</p>{NOTICE if k < late else ''}<p>more of {k}</p></div></body></html>")


def rank(url, html):
    return hx.xxhash.xxh3_64_intdigest(html.encode(), seed=hx.xxhash.xxh32_intdigest(url)) >> 1


@pytest.mark.parametrize("part", [1000, 10])
def test_every_page_counts(spark, part):
    # the pages with the least hashes, of which 16 were read before, have the notice, but a third of all lack it
    some = []
    for k, url, html in pages(120, 120):
        bare = html.replace(NOTICE, "")
        if rank(url, html) < 1 << 62:
            some.append((k, url, html))
        elif rank(url, bare) >= 1 << 62:
            some.append((k, url, bare))
    lacking = sum(NOTICE not in html for *_, html in some)
    assert 16 <= len(some) - lacking < 0.9 * len(some)
    n = len(some)
    df = spark.createDataFrame(some, "page_id long, url string, html string")
    got = {r["host"]: json.loads(r["wrapper"]) for r in hx.infer_wrappers(df, part).collect()}["a.example"]
    fixed = {t for item in got["items"] for t in item[4]}
    assert "Our site" in fixed and "Prices in local units." not in fixed
    odd = spark.createDataFrame([*some, (n, "http://a.example/odd", "<html><body><section><h5>seen once</h5></section></body></html>")], "page_id long, url string, html string")
    signs = {item[0].split(".")[0] for r in hx.infer_wrappers(odd, part).collect() for item in json.loads(r["wrapper"])["items"]}
    assert "<section" in signs  # a single page of many takes part, whatever its hash


def test_parts_merge_to_what_all_pages_give():
    made = [hx.Page(h) for *_, h in pages(60, 40)]
    whole = hx.Wrapper(made)
    parts = [hx.Wrapper.of_state(hx.Wrapper(made[k : k + 15]).state()) for k in range(0, 60, 15)]
    first, *more = parts
    for other in more:
        first.merge(other)
    first.texts = [hx.Counter(dict.fromkeys(t, 0)) for t in first.texts]
    tallies = [tuple(hx.Counter() for _ in range(3)) for _ in range(2)]
    for k, page in enumerate(made):
        first.tally(page, *tallies[k % 2])
    first.settle(tallies)
    assert first.to_json() == whole.to_json() and first.n_pages == 60
