"""Two-way search: level-by-level from below and long sets from above, counted together."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame

from ..model import Known, PassLog, TooManyPatterns
from ..operators.antichain import Cover, maximal_sets
from ..operators.counting import count_itemsets
from ..operators.encode import encode
from .levelwise import generate
from .lookahead import STATE_NODES, MiningResult


def split_long_sets(long_sets: set[frozenset], infrequent: list[tuple[int, ...]], limit: int) -> set[frozenset] | None:
    """Splits long sets until none contains an infrequent set; None once there are more than `limit`.

    A long set that contains one is replaced by the sets with one of its items removed; only sets that are
    in no other long set stay. Infrequent sets are handled one by one, so one removal per set and step does.
    """
    for bad in map(frozenset, infrequent):
        hit = [s for s in long_sets if bad <= s]
        if not hit:
            continue
        long_sets = {s for s in long_sets if not bad <= s}
        new = {s - {x} for s in hit for x in bad}
        for s in sorted(new, key=len, reverse=True):
            if s and not any(s <= other for other in long_sets):
                long_sets.add(s)
        if len(long_sets) > limit:
            return None
    return long_sets


def mine_two_way(tx: DataFrame, minsup, *, max_long_sets: int = 20_000, max_itemsets: int = STATE_NODES) -> MiningResult:
    """Past max_long_sets the long sets are given up and the run goes on from below alone (logged)."""
    spark = tx.sparkSession
    began = time.time()
    data = encode(tx, minsup)
    log = PassLog()
    log.add("two-way", itemsets_counted=len(data.labels), frequent_found=len(data.labels), physical_scans=1, seconds=time.time() - began)
    n = len(data.labels)
    long_sets: set[frozenset] | None = {frozenset(range(n))} if n else set()
    tried: set[frozenset] = set()
    known: dict[tuple[int, ...], Known] = {(i,): Known(s, s, "item", 1) for i, s in enumerate(data.supports)}
    level, cover, k = [(i,) for i in range(n)], Cover(), 1
    try:
        while level:
            candidates, k = generate(level), k + 1
            if len(candidates) > max_itemsets:
                raise TooManyPatterns(f"{len(candidates)} candidates of {k} items")
            began = time.time()
            # below a frequent long set nothing needs counting, but it still takes part in generation
            hidden = [c for c in candidates if cover.covers(c)]
            open_ = [c for c in candidates if not cover.covers(c)]
            long_open = [tuple(sorted(s)) for s in long_sets or () if s not in tried and len(s) > k]
            if not open_ and not long_open:
                level = hidden
                continue
            supports = count_itemsets(data.blocks, open_ + long_open).tolist()
            found = [c for c, s in zip(open_, supports) if s >= data.minsup]
            for c, s in zip(open_, supports):
                if s >= data.minsup:
                    known[c] = Known(s, s, "counted", k)
            bad = [c for c, s in zip(open_, supports) if s < data.minsup]
            long_hits = 0
            for c, s in zip(long_open, supports[len(open_) :]):
                tried.add(frozenset(c))
                if s >= data.minsup:
                    known[c] = Known(s, s, "counted", k)
                    cover.add(c)
                    long_hits += 1
                else:
                    bad.append(c)
            if long_sets is not None:
                long_sets = split_long_sets(long_sets, sorted(bad, key=len), max_long_sets)
            log.add("two-way", nodes_counted=len(open_), itemsets_counted=len(open_) + len(long_open), bounded_hits=long_hits, covered_nodes=len(hidden), frequent_found=len(found) + long_hits, physical_scans=1, frontier_rows=len(long_sets or ()), known_rows=len(known), seconds=time.time() - began)
            level = sorted(found + hidden)
        best = maximal_sets(known)
        return MiningResult(spark, data.labels, data.n, data.minsup, {s: known[s] for s in best}, log, log.passes)
    finally:
        data.release()
