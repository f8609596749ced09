"""Proof that a result is all and only the maximal frequent sets, without enumerating the frequent ones."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators.antichain import Cover, maximal_sets
from ..operators.counting import count_nodes
from ..operators.encode import encode
from .lookahead import MiningResult


def minimal_transversals(sets: list[frozenset], limit: int = 200_000) -> list[frozenset]:
    """Minimal sets that meet every given set, built one set at a time."""
    found = [frozenset()]
    for s in sets:
        hit = [t for t in found if t & s]
        new = {t | {x} for t in found if not t & s for x in s}
        found = hit + [t for t in new if not any(h <= t for h in hit)]
        if len(found) > limit:
            raise ValueError(f"more than {limit} transversals")
    return found


def certify(tx: DataFrame, result: MiningResult, limit: int = 200_000) -> dict[str, bool]:
    """antichain: no set in another; sound: every set is frequent with its support and no one-item extension
    is; complete: every set outside all results is infrequent, checked on the minimal such sets, which are
    the minimal transversals of the results' complements."""
    data = encode(tx, result.minsup)
    try:
        rank = {x: k for k, x in enumerate(data.labels)}
        sets = [tuple(sorted(rank[result.labels[i]] for i in s)) for s in result.sets]
        supports = [k.support for k in result.sets.values()]
        everything = range(len(data.labels))
        antichain = len(maximal_sets(sets)) == len(sets)
        tails = [tuple(i for i in everything if i not in set(s)) for s in sets]
        _, around = count_nodes(data.blocks, [(s, t) for s, t in zip(sets, tails)], with_full=False)
        _, own = count_nodes(data.blocks, [(s[:-1], s[-1:]) for s in sets], with_full=False)
        sound = all(int(o[0]) >= result.minsup and (s is None or int(o[0]) == s) for o, s in zip(own, supports)) and all((a < result.minsup).all() for a in around)
        borders = minimal_transversals(sorted((frozenset(everything) - set(s) for s in sets), key=len), limit) if sets else [frozenset([i]) for i in everything]
        open_ = [tuple(sorted(t)) for t in borders if t]
        _, counts = count_nodes(data.blocks, [(t[:-1], t[-1:]) for t in open_], with_full=False)
        cover = Cover()
        for s in sets:
            cover.add(s)
        complete = all(int(c[0]) < result.minsup and not cover.covers(t) for c, t in zip(counts, open_))
        return {"antichain": antichain, "sound": sound, "complete": complete and (bool(sets) or not len(data.labels))}
    finally:
        data.release()
