"""The measured figures of FIXTURES.md on the middle-sized tables, in a task, up to five hops."""

from itertools import permutations

import duckdb
import numpy as np
import pytest

from tierflow.operators import loop
from tierflow.plans import oracles

DIR = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def market():
    con = duckdb.connect()
    for t in ("lineitem", "orders", "customer", "supplier", "part"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DIR}/{t}.parquet'")
    weights, volumes = {}, {}
    for u, v, w, c in con.sql(f"WITH {oracles.LV} SELECT u, v, w, c FROM lv ORDER BY u, v, w").fetchall():
        weights.setdefault((u, v), []).append(w)
        volumes.setdefault((u, v), []).append(c)
    return weights, volumes


def candidates(market, hops, s=9, t=11):
    place = {e: i for i, e in enumerate(market[0])}
    others = [x for x in range(25) if x not in (s, t)]
    paths = ((s, *mid, t) for n in range(hops) for mid in permutations(others, n))
    return np.array([[place[e] for e in zip(p, p[1:])] + [len(place)] * (hops + 1 - len(p)) for p in paths], dtype=np.int32)


@pytest.mark.parametrize("hops, q, routes, fills, distinct, output", [(3, 2000, 530, 134, 64, 1986.8464), (4, 5000, 11156, 373, 200, 4866.4759), (5, 5000, 223676, 376, 203, 4866.0166)])
def test_goldens(market, hops, q, routes, fills, distinct, output):
    given = candidates(market, hops)
    assert len(given) == routes

    def run(**options):
        return list(loop.routed(loop.Book([*market[0].values()], [*market[1].values()]), given, q, **options))

    fixed = run(k=160, bands=100)
    for options in ({"k": 64, "bands": 20}, {"k": 160, "bands": 1}, {"k": 64, "bands": 12, "rule": "geometric"}, {"k": 8, "bands": 100, "policy": "weighed"}, {"k": 160, "bands": 100, "policy": "weighed"}):
        log = run(**options)
        assert [x[2:5] for x in log] == [x[2:5] for x in fixed]
        assert (len(log), len({x[2] for x in log}), round(sum(loop.output(x[3], x[4]) for x in log), 4)) == (fills, distinct, output)
        if options.get("policy"):
            sizes = [x[5] for x in log if x[8]]
            assert len(sizes) <= 1.5 * fixed[-1][1] + 3 and min(sizes) >= 8 and max(sizes) <= max(160, routes // 4)
            turns = [b > a for a, b in zip(sizes, sizes[1:]) if a != b]
            assert sum(x != y for x, y in zip(turns, turns[1:])) <= 2  # it settles
    with pytest.raises(AssertionError):  # stopping at k routes wherever they lie is wrong
        assert [x[2:5] for x in run(k=64, bands=20, capped=False)] == [x[2:5] for x in fixed]


def test_demotions_go_to_the_band_of_their_key():
    # three routes are hot, 6 1 5 and 3 8 wait; route 4 rises past the bound and comes back with the second band
    weights = [[10], [20, 45], [30], [40], [50], [60], [70], [80]]
    volumes = [[5], [2, 5], [5], [5], [5], [5], [5], [5]]
    hops = np.arange(8, dtype=np.int32)[:, None]
    log = list(loop.routed(loop.Book(weights, volumes), hops, 27, 3, 3))
    assert [x[2] for x in log] == [0, 1, 2, 3, 1, 4] and [x[3] for x in log] == [5, 2, 5, 5, 5, 5] and log[-1][1] == 2
