"""The page reader and the labeller: broken and very long pages, gradients, labels against the article element."""

import re
import time

import numpy as np
import pytest

from lazydoc.llm import html_text as ht


def _texts(page):
    return [b[0] for b in ht.blocks(page)]


@pytest.mark.parametrize("piece", ['<a "x ', "<div>x", "<![CDATA[x", "<a x'>", "<!-- ", "<b><p>x</p>", "<a b='", "< ", "<script>", '<i class="', "<p <p "])
def test_broken_pages_take_linear_time(piece):
    took = []
    for n in (20_000, 80_000):
        began = time.process_time()
        ht.blocks("<p>first</p>" + piece * n)
        took.append(time.process_time() - began)
    assert took[1] < 12 * took[0] + 0.5 and took[1] < 10


def test_broken_mark_up_keeps_its_text():
    assert _texts("<p>a &lt; b</p><p>1 < 2<p>x") == ["a < b", "1 < 2", "x"]
    assert _texts('<a href="x>one</a><p>two') == ["one", "two"]  # a quote that nothing closes
    assert _texts("<p title='a > b' >in</p >out") == ["in", "out"]
    assert _texts('<p title="1 < 2">in</p>') == ["in"]
    assert _texts("<!-- <p>no</p> --><p>yes<![CDATA[ <b> ]]></p><!DOCTYPE x><?php x ?>end") == ["yes <b>", "end"]
    assert _texts("<script>if (a<b) x</script>t<style>p{}</style><p hidden>u") == ["t", "u"]
    assert _texts("<ul><li>a<li>b</ul><b>c<p>d</b>e") == ["a", "b", "c", "d e".replace(" ", "")]
    assert _texts("") == [] and _texts("<") == ["<"] and _texts("plain") == ["plain"]


def test_links_and_paths():
    found = ht.blocks('<div class="nav-menu"><a href=x>ab</a> c</div><h1>T</h1>')
    assert found[0][3] == 2 and found[0][2] == "menu" and found[1][2] == "h1"
    row = ht.vectors(found)[0]
    assert {int(i) for i in np.flatnonzero(row[:ht.PATH])} == {ht._bucket(m, ht.PATH) for m in ("div", "nav", "menu")}


def test_a_long_page_reads_as_a_short_one(monkeypatch):
    rng = np.random.default_rng(1)
    page = ht.blocks("".join(ht.generated_page(rng)[0] for _ in range(6)))
    model = ht.Labeller()
    x, mask, _ = ht.padded([ht.vectors(page)])
    monkeypatch.setattr(ht, "STRETCH", 7)
    assert model.long_page(page) == pytest.approx(model.probabilities(x, mask)[:, 0], abs=1e-5)


def test_five_megabytes_of_blocks():
    page = "<div><p>word " * 350_000
    began = time.process_time()
    assert len(ht.blocks(page)) == 350_000
    assert time.process_time() - began < 60


def test_gradients_against_finite_differences():
    rng = np.random.default_rng(2)
    model = ht.Labeller()
    model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
    x = rng.standard_normal((5, 3, ht.INPUT)) * 0.3
    mask = np.ones((5, 3))
    mask[3:, 1] = 0
    y = (rng.random((5, 3)) < 0.5) * mask

    def loss():
        states = np.concatenate([model._pass(s, x, mask)[0] for s in "fb"], axis=2).astype(np.float64)
        p = model._sigmoid(states @ model.p["o"] + model.p["c"])
        return -(mask * (y * np.log(p) + (1 - y) * np.log(1 - p))).sum() / mask.sum()

    grads = model.gradients(x, mask, y)
    for name, grad in grads.items():
        flat = model.p[name].reshape(-1)
        for i in rng.choice(len(flat), min(6, len(flat)), replace=False):
            kept, step = flat[i], 1e-2
            flat[i] = kept + step
            high = loss()
            flat[i] = kept - step
            low = loss()
            flat[i] = kept
            assert (high - low) / (2 * step) == pytest.approx(float(grad.reshape(-1)[i]), abs=3e-4)


def test_labels_against_the_article_element(spark):
    rows = spark.read.parquet("/root/testdata/sf0.001/pages.parquet").collect()
    model, wrong, total = ht.trained(), 0, 0
    for r in rows:
        page = r["html"] or ""
        inside = re.search(r"<article.*?</article>", page, re.S)
        if not inside:
            continue
        found = ht.blocks(page)
        if not found:
            continue
        x, mask, _ = ht.padded([ht.vectors(found)])
        keep = model.probabilities(x, mask)[:, 0] >= 0.5
        want = set(_texts(inside[0]))
        total += len(found)
        wrong += sum(bool(k) != (b[0] in want) for b, k in zip(found, keep, strict=True))
    assert total > 200 and wrong <= 0.02 * total


def test_extract_edge_cases(spark):
    frame = spark.createDataFrame([(1, None, "t"), (2, "", "t"), (2, "", "t"), (3, "<p>", "t"), (4, "<nav>Home</nav>", "t")], "page_id long, html string, text string")
    got = sorted((r["page_id"], r["n_chars"] == len(r["text"])) for r in ht.extract(frame).collect())
    assert got == [(1, True), (2, True), (2, True), (3, True), (4, True)]
    assert ht.extract(frame.limit(0)).count() == 0
