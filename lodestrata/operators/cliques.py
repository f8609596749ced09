"""Maximal cliques of the graph of frequent pairs, as candidates for long sets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .antichain import maximal_sets


def maximal_cliques(pairs: DataFrame, direction: str = "up", limit: int = 200_000) -> DataFrame:
    """pairs (a, b) with a < b -> (itemset array<string>). The graph has at most as many edges as frequent
    pairs and is collected under `limit`; vertices without an edge aren't in it.

    'up' grows cliques by common neighbours; 'down' starts from all vertices and splits at missing edges.
    """
    spark = pairs.sparkSession
    edges = [(r["a"], r["b"]) for r in pairs.select("a", "b").limit(limit + 1).collect()]
    if len(edges) > limit:
        raise ValueError(f"more than {limit} edges")
    near: dict[str, set[str]] = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    found = _up(near) if direction == "up" else _down(near)
    return spark.createDataFrame([(sorted(c),) for c in found], "itemset array<string>").withColumn("n_items", F.size("itemset").cast("bigint"))


def _up(near: dict[str, set[str]]) -> list[frozenset]:
    """Vertices in order of remaining degree; pivoting skips branches that can't be maximal."""
    out: list[frozenset] = []

    def grow(have: set, may: set, done: set) -> None:
        if not may and not done:
            out.append(frozenset(have))
            return
        pivot = max(may | done, key=lambda v: (len(near[v] & may), v))
        for v in sorted(may - near[pivot]):
            grow(have | {v}, may & near[v], done & near[v])
            may = may - {v}
            done = done | {v}

    order, left = [], {v: set(n) for v, n in near.items()}
    while left:
        v = min(left, key=lambda x: (len(left[x]), x))
        order.append(v)
        for u in left.pop(v):
            left[u].discard(v)
    place = {v: k for k, v in enumerate(order)}
    for v in order:
        grow({v}, {u for u in near[v] if place[u] > place[v]}, {u for u in near[v] if place[u] < place[v]})
    return out


def _down(near: dict[str, set[str]]) -> list[frozenset]:
    vertices = sorted(near)
    number = {v: k for k, v in enumerate(vertices)}
    sets = {frozenset(range(len(vertices)))} if vertices else set()
    for i, a in enumerate(vertices):
        missing = {number[b] for b in vertices[i + 1 :] if b not in near[a]}
        if not missing:
            continue
        hit = [s for s in sets if i in s and s & missing]
        sets.difference_update(hit)
        new = {s - {i} for s in hit} | {s - missing for s in hit}
        sets |= new
        sets = {frozenset(s) for s in maximal_sets(sets)}
    return [frozenset(vertices[k] for k in s) for s in sets]
