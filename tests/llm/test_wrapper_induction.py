"""Wrapper induction: the matcher against brute force, and pages whose text the wrapper decides."""

import json
from itertools import combinations

import numpy as np

from keyset.llm import wrappers as w


def best_match(a, b):
    """Simple tree matching by trying every order-keeping choice of pairs of children."""
    if a[w.LABEL] != b[w.LABEL]:
        return 0
    p, q, best = a[w.CHILDREN], b[w.CHILDREN], 0
    for n in range(1, min(len(p), len(q)) + 1):
        for x in combinations(p, n):
            for y in combinations(q, n):
                parts = [best_match(i, j) for i, j in zip(x, y, strict=True)]
                best = max(best, sum(parts))
    return 1 + best


def random_tree(rng, depth):
    kids = [random_tree(rng, depth - 1) for _ in range(rng.integers(0, 4))] if depth else []
    return [str(rng.choice(list("abc"))), 1, "x", 3, 0, kids]


def test_matching_is_the_largest():
    rng = np.random.default_rng(2)
    for _ in range(150):
        a, b = random_tree(rng, 3), random_tree(rng, 3)
        b[w.LABEL] = a[w.LABEL] if rng.random() < 0.8 else b[w.LABEL]
        size, pairs = w.matching(a, b, {})
        assert size == best_match(a, b)
        assert size == 0 or size == 1 + sum(w.matching(a[w.CHILDREN][i], b[w.CHILDREN][j], {})[0] for i, j in pairs)
        assert pairs == sorted(pairs) and len({i for i, _ in pairs}) == len({j for _, j in pairs}) == len(pairs)


def induced(pages):
    whole = None
    for p in pages:
        own = w.plain(w.shape([w.tree(p)]))
        whole = own if whole is None else w.bounded(w.merge(whole, own))
    return json.loads(json.dumps(whole))


def test_the_wrapper_decides():
    def page(i, more=""):
        return f"<body><div class=box><p>All rights of this house are kept</p></div><div class=story id=p{i}><h2>Title {i}</h2><div class=line>Read on paper too</div><p>own words {i}</p><p>and {i * 7}</p>{more}</div><div class=box2><a href=x>links here {i}</a></div></body>"

    pages = [page(i) for i in range(5)]
    wrapper = induced(pages)
    for i, p in enumerate(pages):
        assert w.extract(p, wrapper) == f"Title {i}\nown words {i}\nand {i * 7}"
        assert "Read on paper" in w.extract(p, None)  # without the wrapper nothing says that it is template
    assert w.extract(page(9, "<section>new part</section>"), wrapper).endswith("new part")  # what no other page has is content
    assert w.extract("<p>another layout", wrapper) == "another layout"


def test_template_inside_an_article():
    def page(i):
        return f"<article><h1>T{i}</h1><div class=kicker>From our print edition</div><p>text {i}</p></article>"

    wrapper = induced(map(page, range(4)))
    assert w.extract(page(2), wrapper) == "T2\ntext 2"
    assert w.extract(page(2), induced([page(2)])) == "T2\nFrom our print edition\ntext 2"  # one page says nothing
    copies = induced([page(2)] * 6)
    assert w.extract(page(2), copies) == "T2\nFrom our print edition\ntext 2"  # nor do copies


def test_bounds():
    deep = "<div>" * 5_000 + "core" + "</div>" * 5_000 + "<p>after</p>"
    assert w.extract(deep, None).split("\n")[0] == "core"
    pages = [f"<body>{''.join(f'<div class=c{chr(97 + (i * 7 + k) % 26) * (1 + k % 9)}><p>t{i}{k}</p></div>' for k in range(400))}</body>" for i in range(20)]
    wrapper = induced(pages)

    def size(node):
        assert len(node[w.CHILDREN]) <= w.KIDS
        return 1 + sum(map(size, node[w.CHILDREN]))

    assert size(wrapper) <= w.WRAPPER_NODES
    assert w.extract(pages[3], wrapper).count("\n") == 399


def test_rounds_of_merging(spark, monkeypatch):
    monkeypatch.setattr(w, "FAN_IN", 2)
    rows = [(i, "http://a.org/", f"<article><p class=k>same</p><h1>T{i}</h1></article>", "x") for i in range(40)] + [(100, "http://b.org", "", "x"), (101, None, None, None), (None, "http://a.org/9", "<article>T</article>", "x"), (5, "http://a.org/", "<article><p class=k>same</p><h1>T5</h1></article>", "x")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, host string").repartition(9)
    wrappers = {r["host"]: json.loads(r["wrapper"]) for r in w.induce(pages).collect()}
    assert set(wrappers) == {"a.org", "b.org"} and wrappers["a.org"][w.PAGES] == 42
    got = w.main_text(pages).collect()
    assert len(got) == len(rows) and {(r["page_id"], r["text"]) for r in got} >= {(i, f"T{i}") for i in range(40)} | {(100, ""), (101, ""), (None, "T")}
    assert w.main_text(pages.limit(0)).count() == 0
