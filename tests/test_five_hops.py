from itertools import permutations

import pytest

import __spark_entry__ as entry
from tierflow.plans import workloads

DIR = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def market(spark):
    """Ladders by pair, and all simple paths of at most five hops of the flagship pair, by hops and vertices."""
    lv = workloads._kept(spark, DIR)
    ask = workloads.flagship(lv).first()
    book = {}
    for r in sorted(lv.collect(), key=lambda r: r.w):
        book.setdefault((r.u, r.v), []).append([r.w, r.c])
    others = {v for e in book for v in e} - {ask.s, ask.t}
    paths = [(ask.s, *mid, ask.t) for n in range(5) for mid in permutations(sorted(others), n)]
    return book, [p for p in paths if all(e in book for e in zip(p, p[1:]))]


def brute_fills(book, paths, q):
    book, out = {e: [list(x) for x in ladder] for e, ladder in book.items()}, []
    routes = [list(zip(p, p[1:])) for p in paths]
    while q:
        live = [(sum(book[e][0][0] for e in r), i) for i, r in enumerate(routes) if all(book[e] for e in r)]
        if not live:
            break
        key, i = min(live)
        amount = min(q, *(book[e][0][1] for e in routes[i]))
        for e in routes[i]:
            book[e][0][1] -= amount
            if not book[e][0][1]:
                book[e].pop(0)
        out.append((len(out) + 1, i + 1, amount, key))
        q -= amount
    return out


def test_candidates_of_five_hops(spark, market):
    _, paths = market
    want = {n: sum(len(p) == n + 1 for p in paths) for n in range(1, 6)}
    assert {r.hops: r.routes for r in entry.queries()["candidate_growth_h5"](spark, DIR).collect()} == want and want[5]


def test_prices_of_five_hops(spark, market):
    book, paths = market
    want = {(i + 1, len(p) - 1, sum(book[e][0][0] for e in zip(p, p[1:])), min(book[e][0][1] for e in zip(p, p[1:]))) for i, p in enumerate(paths)}
    assert {tuple(r) for r in entry.queries()["route_prices_h5"](spark, DIR).collect()} == want


@pytest.mark.parametrize("method", ["full_rerank", "two_set", "banded", "adaptive"])
def test_fills_of_five_hops(spark, market, method):
    book, paths = market
    want = brute_fills(book, paths, workloads.DEMAND)
    assert max(len(paths[r - 1]) for _, r, _, _ in want) > 4
    assert sorted(tuple(r) for r in entry.queries()[f"fills_{method}_h5"](spark, DIR).collect()) == want
