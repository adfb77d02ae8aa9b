import json

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tierflow.llm import decontaminate, html_text, near_dup, secret_scan, shingles

WORDS = [f"w{i}" for i in range(400)]


def prose(seed, n):
    return " ".join(np.random.default_rng(seed).choice(WORDS, n))


@pytest.mark.parametrize("changed", [20, 60, 200])
def test_signatures_estimate_weighted_similarity(changed):
    draw = np.random.default_rng(1)
    a = draw.integers(0, 1 << 62, 800).astype(np.uint64)
    b = np.concatenate([a[changed:], a[-50:], draw.integers(0, 1 << 62, changed).astype(np.uint64)])
    same = (near_dup.signature(a, 2048) == near_dup.signature(b, 2048)).mean()
    assert abs(same - shingles.overlap(a, b)) < 0.05


def brute_classes(docs):
    hashed = {d: shingles.shingle_hashes(shingles.word_hashes(t)) for d, t in docs}
    root = {d: d for d, _ in docs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(hashed)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if shingles.overlap(hashed[a], hashed[b]) >= 0.8:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {d: find(d) for d in ids}


def copies():
    docs, n = [], 0
    for seed in range(12):
        base = prose(seed, 120).split()
        for copy in range(seed % 5 + 1):
            words = list(base)
            for j in range(copy % 3):
                words[40 * j + 3] = f"new{seed}{copy}{j}"
            docs.append((n, " ".join(words)))
            n += 1
    return [*docs, (900, None), (901, ""), (902, "..."), (903, "one two"), (904, "One, two!")]


def test_near_duplicates_are_the_brute_force_classes(spark):
    docs = copies()
    got = near_dup.near_duplicates(spark.createDataFrame([(d, t, 1) for d, t in docs], "doc_id long, text string, class_id int"))
    assert {r.doc_id: r.class_id for r in got.collect()} == brute_classes(docs)


def strays(n=150, words=150):
    """Copies of one text, each with up to eight changed words: many pairs of a bucket lie just below the threshold."""
    base, draw = prose(77, words).split(), np.random.default_rng(5)
    docs = []
    for i in range(n):
        text = list(base)
        for j in draw.choice(words, draw.integers(0, 9), replace=False):
            text[j] = f"x{i}_{j}"
        docs.append((i, " ".join(text)))
    return docs


def test_a_large_group_of_copies_and_strays_is_whole(spark):
    docs = strays()
    got = near_dup.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string"))
    assert {r.doc_id: r.class_id for r in got.collect()} == brute_classes(docs)


def test_parity_bits_that_differ_never_outnumber_shingles_that_differ():
    some = [shingles.shingle_hashes(shingles.word_hashes(t)) for _, t in strays(30)]
    for a in some:
        for b in some:
            apart = sum(int(x).bit_count() for x in (near_dup.parity_bits(a) ^ near_dup.parity_bits(b)).view(np.uint64))
            s = shingles.overlap(a, b)
            assert apart <= round((len(a) + len(b)) * (1 - s) / (1 + s))


def test_near_duplicates_of_nothing_and_of_repeats(spark):
    assert near_dup.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    rows = [(1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (2, "a b c d e f")]
    docs = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, count string")
    assert [tuple(r) for r in near_dup.near_duplicates(docs).collect() if r.doc_id == 2] == [(2, 1, 2)]
    assert sorted(str(r.doc_id) for r in near_dup.one_per_class(docs).collect()) == ["1", "None"]


def brute_matches(text, items):
    words = shingles.word_hashes(text)
    have, out = shingles.shingle_hashes(words), {}
    for i, t in items:
        want = shingles.shingle_hashes(shingles.word_hashes(t))
        n = min(len(want), len(have))
        best = max((shingles.overlap(have[a : a + n], want) for a in range(len(have) - n + 1)), default=0) if n else 0
        if best >= 0.8:
            out[i] = best
    return out


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(0, 3), st.booleans())
def test_windows_find_what_brute_force_finds(seed, edits, alone):
    draw = np.random.default_rng(seed)
    items = [(i, prose(1000 + i, 30 + 7 * i)) for i in range(8)]
    words = items[int(draw.integers(8))][1].split()
    for _ in range(edits):
        words[int(draw.integers(len(words)))] = "edited"
    text = " ".join(words) if alone else f"{prose(seed, 50)} {' '.join(words)} {prose(seed + 1, 70)}"
    got = decontaminate.Index(items).matches(text)
    assert {m[0]: m[3] for m in got} == brute_matches(text, items)


def test_decontamination_frames(spark):
    item = prose(5, 40)
    docs = spark.createDataFrame([(1, f"{prose(6, 30)} {item}", "a"), (2, prose(7, 90), "b"), (3, None, "c"), (4, "", "d"), (None, item, "e")], "doc_id long, text string, item_id string")
    bench = spark.createDataFrame([(9, item), (10, None), (11, ""), (None, prose(8, 20)), (12, prose(9, 25))], "item_id long, text string")
    want = {(1, 9, 30, 40, 1.0), (None, 9, 0, 40, 1.0)}
    for group in (decontaminate.GROUP_SHINGLES, 60):  # one group and several
        assert {tuple(r) for r in decontaminate.matches(docs, bench, group=group).collect()} == want
        assert {r.item_id for r in decontaminate.decontaminated(docs, bench, group=group).collect()} == {"b", "c", "d"}
    assert decontaminate.matches(docs, bench.limit(0)).count() == 0
    assert decontaminate.matches(docs.limit(0), bench).count() == 0


def test_nested_secrets():
    import base64

    inner = base64.b64encode(json.dumps({"password": "hunter2hunter2"}).encode()).decode()
    base, every = secret_scan.all_spans(f"x {base64.b64encode(inner.encode()).decode()} y")
    assert not base and every


def blocks(page):
    return html_text.main_text(page).split("\n\n")


def test_an_article_is_kept_around_its_boxes():
    long = [f"<p>{prose(i, 80)}</p>" for i in range(3)]
    boxes = "<aside><p>Ad</p></aside><form><p>Send</p></form><div class='ad'><p>Buy</p></div>"
    page = f"<nav><p>Menu</p></nav><article><h1><a href='/'>Title</a></h1>{boxes}<p>A lead.</p>{boxes}{''.join(long)}{boxes}<p>An end.</p>{boxes}<p><a href='/x'>Linked end</a></p></article><p>Outside</p>"
    assert blocks(page) == ["Title", "A lead.", *(prose(i, 80) for i in range(3)), "An end.", "Linked end"]


def test_boxes_do_not_split_a_page_without_an_article():
    box = "<aside><p>Ad</p></aside><aside><p>Ad</p></aside>"
    page = f"<h1><a href='/'>Title</a></h1>{box}<p>A lead.</p>{box}<p>{prose(1, 80)}</p>{box}<p>An end.</p>"
    assert blocks(page) == ["Title", "A lead.", prose(1, 80), "An end."]


@pytest.mark.parametrize("wrapper", ["div class='content has-sidebar'", "div class='site header-fixed'", "div class='sidebar'", "form id='aspnetForm'", "div class='modal'"])
@pytest.mark.parametrize("inner", ["article", "div"])
def test_a_wrapper_of_the_page_is_no_furniture(wrapper, inner):
    page = f"<nav>Menu</nav><{wrapper}><{inner}><h1>Title</h1><p>{prose(1, 60)}</p></{inner}></{wrapper.split()[0]}><div class='site-footer'>Foot</div>"
    assert blocks(page) == ["Title", prose(1, 60)]


def test_headings_of_an_article_are_no_furniture():
    page = f"<article><div class='article-header'><h1>Title</h1></div><h2 id='related-work'>Related work</h2><p>{prose(1, 60)}</p><h2 id='search'>Search</h2><p>{prose(2, 60)}</p><div class='share-links'>Share</div></article>"
    assert blocks(page) == ["Title", "Related work", prose(1, 60), "Search", prose(2, 60)]


def test_comments_are_no_article():
    comments = f"<article class='comment'><p>{prose(2, 90)}</p></article><section id='comments'><article><p>{prose(3, 90)}</p></article></section>"
    assert blocks(f"<div><h1>Title</h1><p>{prose(1, 60)}</p></div>{comments}") == ["Title", prose(1, 60)]
    assert blocks(f"<main><h1>Title</h1><p>{prose(1, 60)}</p>{comments}</main>") == ["Title", prose(1, 60)]


@pytest.mark.parametrize("body", ["<body>", ""])
def test_an_unclosed_head_ends_where_the_body_begins(body):
    assert blocks(f"<head><title>No</title><script>'<div>'</script>{body}<p>{prose(1, 60)}</p>") == [prose(1, 60)]


def test_hidden_text_stays_hidden():
    assert blocks(f"<div hidden><main><h1>No</h1><p>{prose(1, 60)}</p></main></div><p>{prose(2, 60)}</p><div class='cookie-banner'><p>{prose(3, 20)}</p></div>") == [prose(2, 60)]


def test_hot_keys_take_the_other_way_with_the_same_classes(spark, monkeypatch):
    monkeypatch.setattr(near_dup, "_hot", lambda rows: 3)
    docs = [*strays(60), *((1000 + i, prose(3, 60)) for i in range(20)), *((2000 + i, None) for i in range(5))]
    got = near_dup.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string"))
    assert {r.doc_id: r.class_id for r in got.collect()} == brute_classes(docs)


def test_a_repeated_id_with_several_texts_loses_none(spark):
    a, b = prose(11, 40), prose(12, 40)
    rows = [(3, a), (5, a), (5, b), (7, b), (7, b), (8, ""), (8, a)]
    kept = near_dup.one_per_class(spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, digest string"))
    assert sorted((r.doc_id, r.text) for r in kept.collect()) == sorted([(3, a), (5, b), (8, "")])


def test_near_duplicates_of_very_long_texts(spark):
    long = prose(21, 60_000)
    docs = [(1, long), (2, long + " and one more word"), (3, prose(22, 60_000)), (4, "x" * (1 << 20)), (5, "x " * (1 << 18)), (6, "x " * (1 << 18) + "y")]
    got = near_dup.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string"))
    assert {r.doc_id: r.class_id for r in got.collect()} == {1: 1, 2: 1, 3: 3, 4: 4, 5: 5, 6: 5}
