"""Extraction on pages whose main text is known: what the cut adds to the classifier, and pages made to be slow."""

import random
import time

import numpy as np
import pytest

from matplan.llm import html_extract as H


def sentence(r: random.Random, low: int = 8, high: int = 22) -> str:
    words = ["".join(r.choice("bdklmnrst") + r.choice("aeiou") for _ in range(r.randint(1, 4))) for _ in range(r.randint(low, high))]
    if len(words) > 9:
        words[4] += ","
    return " ".join(words).capitalize() + "."


def page(seed: int, named: bool) -> tuple[str, list[str], list[str]]:
    """(html, main blocks, other blocks). `named`: elements and classes say what they hold; else all are plain divs."""
    r = random.Random(seed)
    main, other = [], []

    def say(into, low=8, high=22, many=1):
        into.append(" ".join(sentence(r, low, high) for _ in range(many)))
        return into[-1]

    tag = lambda name, inner, plain="div", attrs="": f"<{name}{attrs}>{inner}</{name}>" if named else f"<{plain}>{inner}</{plain}>"
    links = lambda k: "".join(f"<li><a href='/x'>{say(other, 1, 2)}</a></li>" for _ in range(k))
    menu = tag("nav", f"<ul>{links(r.randint(3, 7))}</ul>")
    head = tag("header", say(other, 3, 6))
    notice = tag("div", tag("p", say(other, 6, 10)), attrs=' class="cookie-notice"')
    form = tag("form", f"<label>{say(other, 2, 3)}</label><input name=q>")
    aside = tag("aside", "".join(tag("p", say(other, 4, 9)) for _ in range(r.randint(1, 3))), attrs=' id="sidebar"')
    body = ""
    for _ in range(r.randint(5, 12)):  # short lines stand between long ones
        short = r.random() < 0.35
        body += tag("p", say(main, 2, 3) if short else say(main, many=r.randint(2, 4)))
    advert = tag("div", say(other, 5, 9), attrs=' class="ad banner"')
    comments = tag("section", "".join(tag("div", tag("p", say(other, 4, 12))) for _ in range(r.randint(1, 4))), attrs=' class="comments"')
    foot = tag("footer", say(other, 3, 7))
    html = f"<html><head><title>t</title><script>var p = '</p>';</script></head><body>{head}{menu}{notice}{tag('article', body)}{advert}{aside}{form}{comments if named else ''}{foot}</body></html>"
    return html, main, [o for o in other if o in html]


def labels(html: str, main: list[str], model: H.Model, named: bool):
    p = H._Reader(html)
    odds = H.log_odds(p.blocks, model, named)
    truth = np.array([b.text in set(main) for b in p.blocks])
    return truth, odds > 0, H.cut(p.blocks, p.parents, odds, model.strength)


def test_named_pages_are_extracted_exactly():
    pages = [page(s, True) for s in range(60)]
    model = H.fit([p[0] for p in pages[:30]])
    for html, main, _ in pages:
        for m in (model, H.DEFAULT):
            assert H.extract(html, m) == "\n".join(main)


def test_the_cut_moves_nodes_to_the_right_side():
    """Without names the classifier errs on short lines within the article; the cut sets most of them right."""
    model = H.fit([page(s, True)[0] for s in range(100, 160)])
    moved = gained = sign_right = cut_right = total = 0
    for s in range(200, 300):
        html, main, _ = page(s, False)
        truth, sign, cut = labels(html, main, model, True)
        moved += int((sign != cut).sum())
        gained += int((cut == truth).sum()) - int((sign == truth).sum())
        sign_right, cut_right, total = sign_right + int((sign == truth).sum()), cut_right + int((cut == truth).sum()), total + len(truth)
    print(f"moved {moved} of {total}, right by sign {sign_right}, by cut {cut_right}")
    # In the first run: 22 of 2,042 moved, all to the right side; 31 errors by sign, 9 by the cut.
    assert moved >= 10 and gained >= 0.8 * moved and total - cut_right <= 0.5 * (total - sign_right)


def test_learning_needs_named_pages_of_both_kinds():
    assert H.fit([]) is H.DEFAULT and H.fit(["<p>only text</p>", ""]) is H.DEFAULT and H.fit(["<article><p>all main</p></article>"]) is H.DEFAULT
    model = H.fit([page(s, True)[0] for s in range(20)])
    assert model.strength in H.STRENGTHS and model.weights.shape == H.PRIOR.shape and not np.allclose(model.weights, H.PRIOR)


def test_cut_is_the_cheapest_labelling():
    """Against all labellings of small pages."""
    r = np.random.default_rng(2)
    for _ in range(60):
        k = int(r.integers(2, 8))
        source = {i: float(v) for i, v in enumerate(r.normal(size=k)) if v > 0}
        sink = {i: float(-v) for i, v in enumerate(r.normal(size=k)) if v < 0 and i not in source}
        edges = [(i, j, float(r.random())) for i in range(k) for j in range(i + 1, k) if r.random() < 0.5]
        cost = lambda keep: sum(c for i, c in source.items() if i not in keep) + sum(c for i, c in sink.items() if i in keep) + sum(c for i, j, c in edges if (i in keep) != (j in keep))
        best = min(cost({i for i in range(k) if m >> i & 1}) for m in range(1 << k))
        assert cost(H.max_flow_cut(k, source, sink, edges)) == pytest.approx(best)


HOSTILE = {
    "open quotes": '<a "' * 250_000,
    "quotes around ends": '<a ">" ' * 140_000 + '"',
    "nested": "<div>x" * 170_000,
    "nested paragraphs": "<div><p>Some words here, and more. <div>x " * 25_000,
    "inline stack": "<b>" * 100_000 + "<div>x</div>" * 60_000,
    "raw elements that never close": "<select>x" * 100_000,
    "ends of nothing": "<div>" * 60_000 + "</span></p></i>" * 50_000,
    "alternating": "<div>x</div><div>A rather long sentence that goes on, and on, to its end here, for it is content.</div>" * 11_000,
    "lists": "<ul><li><a href=x>menu</a><li>long text here. and so on, with commas." * 14_000,
    "signs": "<" * 1_000_000,
    "comments": "<!--" * 250_000,
    "references": "&amp;&#x41;" * 100_000,
    "attributes": "<p " + "class=a " * 120_000 + ">x",
    "bodies": "<head>" + "<body><b>" * 100_000,
}


@pytest.mark.parametrize("name", HOSTILE)
def test_hostile_pages_take_seconds(name):
    t = time.perf_counter()
    H.extract(HOSTILE[name])
    assert time.perf_counter() - t < 20  # a megabyte each; 1 to 5 s on the machine of the first run


def test_markup_of_odd_pages():
    assert H.extract("<article><p>a &lt; b<p>c<br>d <b>e</b></article>") == "a < b\nc d e"
    assert H.extract('<article><p title="a > b">kept</p><!-- <p>gone</p> --><p>also</p></article>') == "kept\nalso"
    assert H.extract("<article><p>one</p><script>if (a < b) '</p>'</script><p>two</article>") == "one\ntwo"
    assert H.extract('<article><p class="x>broken</p><p>here</p></article>') in ("broken\nhere", "here")
    assert H.extract("<article><p>it ends < here") == "it ends < here"
    assert H.extract(None) == H.extract("") == H.extract("<p> \n </p>") == ""


def test_pages_table(spark):
    rows = [(1, "u", page(1, True)[0]), (1, "u", page(1, True)[0]), (2, None, None), (None, "v", ""), (3, "w", page(2, True)[0])]
    df = spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, text string")  # a clashing column
    got = sorted(map(tuple, H.extract_pages(df).collect()), key=str)
    texts = {k: "\n".join(page(k, True)[1]) for k in (1, 2)}
    assert [g[2] for g in got if g[0] == 1] == [texts[1]] * 2 and [g[2:] for g in got if g[0] in (2, None)] == [("", 0)] * 2
    assert [g[2] for g in got if g[0] == 3] == [texts[2]] and all(len(g[2]) == g[3] for g in got)
    assert H.extract_pages(df.where("false")).collect() == []
    assert [r.text for r in H.extract_pages(df.where("page_id = 3"), model=H.DEFAULT).collect()] == [texts[2]]
