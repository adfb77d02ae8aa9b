"""Split-route analytics on Spark: ladders, routes, routers, baselines, measures."""
