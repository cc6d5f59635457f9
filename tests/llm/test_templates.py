"""Branches of small share, and deep ones, stay apart where their labels differ."""

import random
import re
from collections import defaultdict
from math import sqrt

import pytest

from tierfold.llm.queries import QUERIES
from tierfold.llm.urls import filter_urls

URLS = "page_id bigint, url string"


def verdicts(spark, urls, bad):
    """(url, verdict, template) where every page is labelled."""
    labels = spark.createDataFrame([(i, int(bad(u))) for i, u in enumerate(urls)], "id bigint, bad int")
    return {(urls[r.page_id], r.verdict, r.template) for r in filter_urls(spark.createDataFrame(list(enumerate(urls)), URLS), labels).collect()}


def test_small_share(spark):
    """One branch of a hundred, 1 % of its host's pages, all bad."""
    urls = [f"http://hot.org/{chr(97 + b // 10)}{chr(97 + b % 10)}/{k}" for b in range(100) for k in range(30)]
    got = verdicts(spark, urls, lambda u: "/dd/" in u)
    assert {v for u, v, _ in got if "/dd/" in u} == {"block"} and {t for u, _, t in got if "/dd/" in u} == {"/dd/*"}
    assert {v for u, v, _ in got if "/dd/" not in u} == {"allow"}


def test_deep_branch(spark):
    """Labels differ at the tenth level; deeper than that, and where nothing differs, there are wildcards only."""
    deep = "/".join("abcdefghi")
    urls = [f"http://deep.org/{deep}/{'spam' if k % 2 else 'news'}/x/{k}" for k in range(200)] + [f"http://flat.org/{'y/' * 300}{k}" for k in range(3)]
    got = verdicts(spark, urls, lambda u: "/spam/" in u)
    assert {(v, t) for u, v, t in got if "/spam/" in u} == {("block", "/*" * 9 + "/spam/*/*")}
    assert {v for u, v, _ in got if "/spam/" not in u} == {"allow"}
    assert {t for u, _, t in got if "flat.org" in u} == {"/*" * 301}


def segments(path):
    def one(x):
        if re.search(r"^(?=.*[0-9])[0-9a-fA-F-]{8,}(?:\.[a-z]{2,5})?$", x):
            return "{h}"
        return "{s}" if len(x) > 40 or re.search("(?:-[^-]+){3}", x) else re.sub("[0-9]+", "{n}", x)

    return tuple(one(x) for x in re.sub("^/", "", path).split("/")) if path else ()


def brute(pages, labels):
    """page → (template, purity, verdict) by a tree of dictionaries. pages: (id, host, path); labels: id → bad."""
    known = [labels[p] for p, _, _ in pages if p in labels]
    prior = sum(known) / len(known) if known else 0.0
    out = {}

    def grow(rows, level, template):
        done = [r for r in rows if len(r[2]) == level]
        below = defaultdict(list)
        for r in rows:
            if len(r[2]) > level:
                below[r[2][level]].append(r)
        if done:
            yield template, done
        if not below:
            return
        count = lambda x: (len([r for r in x if r[0] in labels]), sum(labels.get(r[0], 0) for r in x))
        every = [r for x in below.values() for r in x]
        lab, bad = count(every)
        limit = 2.58 if len(below) > 0.5 * len(every) else 1.0
        rest = []
        for value, x in below.items():
            a, b = count(x)
            apart = False
            if a and lab - a:
                pooled = bad / lab
                apart = abs(b / a - (bad - b) / (lab - a)) > limit * sqrt(pooled * (1 - pooled) * (1 / a + 1 / (lab - a)))
            if apart:
                yield from grow(x, level + 1, f"{template}/{value}")
            else:
                rest += x
        if rest:
            yield from grow(rest, level + 1, f"{template}/*")

    hosts = defaultdict(list)
    for p, host, path in pages:
        hosts[host].append((p, host, segments(path)))
    for rows in hosts.values():
        leaves = defaultdict(list)
        for template, found in grow(rows, 0, ""):
            leaves[template] += found
        for template, found in leaves.items():
            lab, bad = len([r for r in found if r[0] in labels]), sum(labels.get(r[0], 0) for r in found)
            purity = round((bad + 5.0 * prior) / (lab + 5.0), 6)
            for r in found:
                out[r[0]] = (template, purity, "block" if purity >= 0.5 else "allow")
    return out


@pytest.mark.parametrize("size", ["sf0.001", "sf0.1"])
def test_query_against_a_tree_of_dictionaries(spark, size):
    sf = f"/root/testdata/{size}"
    got = QUERIES["op7_urls"](spark, sf).collect()
    labels = {r.doc_id: int(r.toxic == 1 or r.quality == 0) for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    want = brute([(r.page_id, r.host, r.path) for r in got], labels)
    assert all((r.template, r.purity) == (want[r.page_id][0], pytest.approx(want[r.page_id][1], abs=2e-6)) for r in got)
    assert all(r.verdict == want[r.page_id][2] for r in got if r.rule is None)
    if size == "sf0.1":
        assert len({(r.host, r.template) for r in got}) > len({r.host for r in got})
        assert any(r.verdict == "block" for r in got if r.rule is None)


def test_tree_against_dictionaries(spark):
    """One host with a third of all pages, segments that vary, a very long url, columns with the operator's own names."""
    rng = random.Random(12)
    urls = []
    for i in range(900):
        host = "hot.org" if i % 3 == 0 else f"h{i % 7}.org"
        deep = [rng.choice(["news", "shop", "spam", "a", "b"]), rng.choice([f"user{chr(97 + rng.randrange(26))}{chr(97 + rng.randrange(26))}", "x", "y"]), str(rng.randrange(99))]
        urls.append((i, host, "/" + "/".join(deep[: rng.randint(0, 3)])))
    urls.append((900, "long.org", "/" + "/".join("pq" for _ in range(20_000))))
    labels = {i: int("spam" in p or rng.random() < 0.1) for i, _, p in urls if rng.random() < 0.5}
    df = spark.createDataFrame([(i, f"http://{h}{p}", "x", "y", 0.0) for i, h, p in urls], f"{URLS}, host string, template string, purity double")
    marks = spark.createDataFrame(list(labels.items()), "id bigint, bad int")
    want = brute(urls, labels)
    got = filter_urls(df, marks, rules=[]).collect()
    assert len(got) == len(urls) and {r.page_id: (r.template, r.verdict) for r in got} == {i: (t, v) for i, (t, _, v) in want.items()}
    assert {v for _, _, v in want.values()} == {"allow", "block"}
