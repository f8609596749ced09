"""Maximal-pattern mining on Spark: itemizers, exact miners, baselines, rules, measures and streams."""
