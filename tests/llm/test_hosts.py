"""Verdicts of the method, the bound and odd rows of the host reputation."""

from pyspark.sql import functions as F

from tierflow.llm import host_reputation as rep


def test_hosts_of_blocked_pages_are_blocked_and_odd_rows_judged(spark):
    urls = [f"http://bad.com/de/{i}" for i in range(300)] + [f"http://good.com/fr/{i}" for i in range(300)]
    urls += ["http://bad.com/x", "http://good.com/x", "http://good.com/x", None, "", "no scheme", "HTTP://Sub.Example.ORG/es/1?q#f"]
    pages = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)], "page_id long, url string, host string")
    got = {r.page_id: r for r in rep.filter_urls(pages).collect()}
    assert len(got) == len(urls)
    bad, good, again, none, empty, plain, ruled = (got[i] for i in range(600, 607))
    assert (bad.rule, bad.verdict, good.verdict, again.verdict) == (None, "block", "allow", "allow")
    assert all((r.host, r.path, r.rule, r.verdict) == ("", "", None, none.verdict) for r in (none, empty, plain))
    assert (ruled.host, ruled.path, ruled.rule, ruled.verdict) == ("sub.example.org", "/es/1", "example.org/es/", "block")
    assert rep.filter_urls(pages.limit(0)).count() == 0


def test_bound_is_near_the_beta_quantile(spark):
    import numpy as np

    draw = np.random.default_rng(1)
    for a, b in ((300.0, 20.0), (40.0, 40.0), (8.0, 90.0)):
        bound = spark.range(1).select(rep.lower_bound(F.lit(a), F.lit(b)).alias("x")).first().x
        assert abs(bound - np.quantile(draw.beta(a, b, 200_000), 0.05)) < 0.01
