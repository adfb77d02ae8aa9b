"""Line blocks: surges and dives, odd pages, and pages whose article is not marked."""

import time

import numpy as np
import pytest

from tierflow.llm import html_text as h

WORDS = [f"w{i}" for i in range(400)]


def prose(seed, n):
    return " ".join(np.random.default_rng(seed).choice(WORDS, n))


def brute(weights, block, surge):
    """Lines of the blocks that reach the threshold, without weightless lines at the ends of a stretch."""
    n = len(weights)
    sums = [sum(weights[i : i + block]) for i in range(n)]
    least = max(1, min(surge * max(sums, default=0), h.SURGE_CHARS))
    out, group = [], []
    for i in range(n + 1):
        if i < n and sums[i] >= least:
            group.append(i)
        elif group:
            lines = [j for j in range(group[0], min(group[-1] + block, n)) if weights[j]]
            out.append((lines[0], lines[-1]))
            group = []
    merged = []
    for a, b in out:
        if merged and a <= merged[-1][1]:
            a = merged.pop()[0]
        merged.append((a, b))
    return [(sum(weights[a : b + 1]), a, b) for a, b in merged]


@pytest.mark.parametrize("seed", range(40))
def test_stretches_are_those_of_brute_force(seed):
    draw = np.random.default_rng(seed)
    weights = (draw.integers(0, 2, 60) * draw.integers(0, 2, 60) * draw.integers(0, 200, 60)).tolist()
    for block in (1, 2, 3, 5):
        assert h.stretches(weights, block) == brute(weights, block, h.SURGE)
    assert h.stretches([]) == [] and h.stretches([0, 0]) == []


def test_edges_without_weight_or_with_little_are_cut_by_the_stage():
    links = "".join(f"<p><a href='/{i}'>Somewhere {i}</a></p>" for i in range(6))
    page = f"<body>{links}<p>x</p>{links}<h1>A title</h1><p>{prose(1, 60)}</p><p>Short.</p><p>{prose(2, 60)}</p><p>An end.</p>{links}<p>y</p>{links}</body>"
    assert h.main_text(page).split("\n\n") == ["A title", prose(1, 60), "Short.", prose(2, 60), "An end."]
    every = "\n\n".join(x[0] for x in h.lines_of(page))
    assert every != h.main_text(page)


def test_short_lines_between_long_ones_stay():
    poem = "".join(f"<p>a{i}</p>" for i in range(12))
    page = f"<h1>T</h1><p>{prose(1, 80)}</p>{poem}<p>{prose(2, 80)}</p>"
    assert h.main_text(page).split("\n\n") == ["T", prose(1, 80), *(f"a{i}" for i in range(12)), prose(2, 80)]


@pytest.mark.parametrize("piece", ["<p x", "<head ", "<head>", "<!--", "<script>", "<form>", '<p a="', "<", "</", "<p a='x' b=\"<", "&amp", "<p class=x>", "</div>", "<article>", "<main hidden>", "<svg/>"])
def test_odd_pages_end(piece):
    start = time.time()
    h.main_text(piece * ((1 << 20) // len(piece)))
    assert time.time() - start < 30


def test_attributes_and_signs():
    assert h.main_text('<p title="5" tall">Text here that is long enough</p>') == "Text here that is long enough"
    assert h.main_text("<p a='>'>one &lt;b&gt;\n two&nbsp;three &copy; 1 < 2</p>") == "one <b> two three © 1 < 2"
    assert h.main_text("<p>a<script>'</p>'</SCRIPT>b</p><svg/><p>c</p>") == "a b\n\nc"


def test_extract_frames(spark):
    long = f"<article>{''.join(f'<p>{prose(i, 60)}</p>' for i in range(3000))}</article>"
    rows = [(1, "u", None), (2, None, ""), (3, "v", "<p>hello there</p>"), (3, "v", "<p>hello there</p>"), (None, "w", "<p></p>"), (4, "x", long)]
    pages = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, text int")
    got = {(r.page_id, r.url, r.text, r.n_chars) for r in h.extract(pages).collect()}
    want = "\n\n".join(prose(i, 60) for i in range(3000))
    assert got == {(1, "u", "", 0), (2, None, "", 0), (3, "v", "hello there", 11), (None, "w", "", 0), (4, "x", want, len(want))}
    assert h.extract(pages).count() == 6 and h.extract(pages.limit(0)).count() == 0
