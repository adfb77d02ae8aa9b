from functools import reduce
from itertools import permutations

import numpy as np
import pytest
from pyspark.sql import DataFrame

from tierflow.operators import engine, loop, sizing


def market(seed, n=7, levels=6):
    draw = np.random.default_rng(seed)
    ends = [(u, v) for u in range(n) for v in range(n) if u != v]
    place = {e: i for i, e in enumerate(ends)}
    weights = [sorted(draw.choice(np.arange(-50, 400), levels, replace=False).tolist()) for _ in ends]
    volumes = [draw.integers(1, 20, levels).tolist() for _ in ends]
    paths = [(0, 1), *((0, a, 1) for a in range(2, n)), *((0, a, b, 1) for a in range(2, n) for b in range(2, n) if a != b)]
    hops = np.array([[place[e] for e in zip(p, p[1:])] + [len(ends)] * (4 - len(p)) for p in paths], dtype=np.int32)
    return ends, weights, volumes, hops


def fills(gen):
    return [(x[2], x[3], x[4]) for x in gen]


@pytest.mark.parametrize("seed", range(12))
@pytest.mark.parametrize("k", [1, 3, 8, 64])
def test_all_routers_give_the_reference_fills(seed, k):
    _, w, c, hops = market(seed)
    want = fills(loop.rerank(loop.Book(w, c), hops, 500))
    for bands in (1, 4, 100):
        for policy in ("fixed", "threshold", "proportional", "weighed"):
            assert fills(loop.routed(loop.Book(w, c), hops, 500, k, bands, policy)) == want


def test_depth_first_is_the_reference():
    ends, w, c, hops = market(3)
    number = {tuple(loop.ladders_of(h, len(ends))): i for i, h in enumerate(hops)}
    got = list(loop.searched(loop.Book(w, c), loop.Graph(ends), "depth_first", 0, 1, 3, 300, number))
    assert fills(got) == fills(loop.rerank(loop.Book(w, c), hops, 300))


def test_an_uncapped_bound_is_wrong():
    wrong = 0
    for seed in range(20):
        _, w, c, hops = market(seed, levels=12)
        wrong += fills(loop.routed(loop.Book(w, c), hops, 600, 3, 6, capped=False)) != fills(loop.rerank(loop.Book(w, c), hops, 600))
    assert wrong


def test_keys_never_fall_and_volume_is_kept():
    _, w, c, hops = market(5)
    log = list(loop.routed(loop.Book(w, c), hops, 10**6, 8, 4))
    keys = [x[4] for x in log]
    assert keys == sorted(keys)
    taken = np.zeros(len(w) + 1, dtype=np.int64)
    for x in log:
        taken[hops[x[2]]] += x[3]
    assert all(t <= sum(v) for t, v in zip(taken, c))


def test_one_route_wins_again_after_others():
    # a: S-C-T, b: S-C-B-T
    w = [[100], [200, 400, 700], [50], [200, 500]]
    c = [[5000], [600, 300, 5000], [2000], [900, 2000]]
    hops = np.array([[0, 1, 4], [0, 2, 3]], dtype=np.int32)
    assert fills(loop.routed(loop.Book(w, c), hops, 2000, 1)) == [(0, 600, 300), (1, 900, 350), (0, 300, 500), (1, 200, 650)]


def test_front_moves_and_partial_use_does_not_reprice():
    book = loop.Book([[11_070_000, 11_090_000, 11_100_000]], [[600, 2000, 5000]])
    assert book.take([0], 600) == {0: 20_000} and book.left[0] == 2000
    assert book.take([0], 100) == {} and book.left[0] == 1900


@pytest.mark.parametrize("t, want", [(6, 4), (2, 16), (4, 8)])
def test_hot_set_size(t, want):
    assert sizing.next_k("threshold", 8, t / 8, 1000) == want


def test_edges():
    _, w, c, hops = market(1)
    assert not list(loop.routed(loop.Book(w, c), hops, 0)) and not list(loop.routed(loop.Book(w, c), hops[:0], 5))
    flat = [[7] * 1 for _ in w]
    same = [[10] for _ in w]
    assert fills(loop.routed(loop.Book(flat, same), hops, 90, 2, 5)) == fills(loop.rerank(loop.Book(flat, same), hops, 90))


@pytest.mark.parametrize("options", [{"rule": "geometric"}, {"incidence": False}, {"lazy": False}, {"rule": "geometric", "policy": "weighed"}])
def test_options_change_work_and_no_fill(options):
    for seed in range(6):
        _, w, c, hops = market(seed)
        assert fills(loop.routed(loop.Book(w, c), hops, 500, 4, 6, **options)) == fills(loop.rerank(loop.Book(w, c), hops, 500))


def test_bands_double():
    assert loop.band_sizes(100, 8, 5, "geometric") == [8, 24, 56, 100] and loop.band_sizes(10, 4, 3, "rank") == [4, 8, 10]


def test_path_methods_search_the_graph_and_greed_walks_into_a_dead_end(spark):
    edges = [(0, 2, 1), (2, 3, 1), (0, 4, 10), (4, 1, 10)]
    levels = spark.createDataFrame([(u, v, w, 5, 1) for u, v, w in edges], "u int, v int, w long, c long, n long")
    ask = spark.createDataFrame([(1, 0, 1, 9)], "query_id long, s int, t int, q long")
    specs = [engine.specs(ask, m) for m in ("full_rerank", *loop.FINDERS)]
    rows = engine.route_many(levels, reduce(DataFrame.unionAll, specs)).collect()
    assert sorted((r.method, r.amount, r.key) for r in rows) == sorted((m, 5, 20) for m in ("full_rerank", "round_relax", "queue_relax", "depth_first"))


@pytest.mark.parametrize("hops", [1, 2, 3, 4, 5])
def test_depth_first_finds_the_least_of_all_paths(hops):
    draw = np.random.default_rng(hops)
    for _ in range(40):
        ends = [(u, v) for u in range(7) for v in range(7) if u != v and draw.random() < 0.7]
        weights = [[int(draw.integers(-60, 60)) // 20 * 20] for _ in ends]  # many ties, and walks that gain by circling
        book, place = loop.Book(weights, [[5]] * len(ends)), {e: i for i, e in enumerate(ends)}
        paths = [(0, *mid, 1) for n in range(hops) for mid in permutations(range(2, 7), n)]
        labels = [(sum(weights[place[e]][0] for e in zip(p, p[1:])), len(p), p) for p in paths if all(e in place for e in zip(p, p[1:]))]
        found = loop.by_depth(book, loop.Graph(ends), 0, 1, hops)
        assert (found and (found[0], found[1])) == (min(labels)[::2] if labels else None)


def test_depth_first_leaves_paths_that_cannot_win():
    class Counted(dict):
        asked = 0

        def get(self, *a):
            Counted.asked += 1
            return super().get(*a)

    draw = np.random.default_rng(6)
    ends = [(u, v) for u in range(25) for v in range(25) if u != v]
    graph = loop.Graph(ends)
    graph.out = Counted(graph.out)
    assert loop.by_depth(loop.Book([[int(w)] for w in draw.integers(0, 100_000, len(ends))], [[5]] * len(ends)), graph, 0, 1, 5)
    assert Counted.asked < 1000  # of 11,155 paths of at most three hops that do not end, and more of four


def test_depth_first_runs_many_fills_of_five_hops():
    class Counted(dict):
        asked = 0

        def get(self, *a):
            Counted.asked += 1
            return super().get(*a)

    class Any(dict):
        def __missing__(self, route):
            return 0

    draw = np.random.default_rng(7)
    ends = [(u, v) for u in range(25) for v in range(25) if u != v]
    graph = loop.Graph(ends)
    graph.out = Counted(graph.out)
    book = loop.Book([sorted(draw.integers(0, 100_000, 4).tolist()) for _ in ends], [[5] * 4 for _ in ends])
    keys = [x[4] for x in loop.searched(book, graph, "depth_first", 0, 1, 5, 200, Any())]
    assert len(keys) == 40 and keys == sorted(keys)
    assert Counted.asked < 40 * 1000
