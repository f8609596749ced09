"""Many small data-sets: one exact miner per group, in parallel."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Node, absolute_minsup
from ..operators.antichain import Cover, maximal_sets
from ..operators.frontier import expand, seed_nodes


LOCAL_ROWS = 1_000_000


def mine_local(sets: list[set[str]], minsup: float | int, bounds: bool = True) -> dict[tuple[str, ...], int]:
    """The lookahead search over transactions in memory: maximal sets with supports."""
    least = absolute_minsup(minsup, len(sets)) if sets else 1
    rows: dict[str, int] = {}
    for k, s in enumerate(sets):
        for x in s:
            rows[x] = rows.get(x, 0) | 1 << k
    ranked = sorted((m.bit_count(), x) for x, m in rows.items() if m.bit_count() >= least)
    labels, masks = [x for _, x in ranked], [rows[x] for _, x in ranked]

    def mask(items) -> int:
        out = -1
        for i in items:
            out &= masks[i]
        return out

    nodes, last = seed_nodes([s for s, _ in ranked])
    known = {last} if last else set()
    while nodes:
        children: list[Node] = []
        for n in nodes:
            m = mask(n.head)
            if mask(n.long_set).bit_count() >= least:
                known.add(tuple(sorted(n.long_set)))
                continue
            own, (items, _, _), _ = expand(n, [(m & masks[i]).bit_count() for i in n.tail], least, labels, "dynamic", bounds)
            known.add(tuple(sorted(items)))
            children += own
        known = set(maximal_sets(known))
        cover = Cover()
        for s in known:
            cover.add(s)
        nodes = [n for n in children if not cover.covers(n.long_set)]
    return {tuple(sorted(labels[i] for i in s)): mask(s).bit_count() for s in known}


def mine_per_group(tx: DataFrame, key: str, minsup: float | int, local_rows: int = LOCAL_ROWS) -> DataFrame:
    """tx (key, tid, item) -> (key, itemset, n_items, support). Groups of at most `local_rows` rows are mined in a task
    each; larger ones, of which there are at most all rows / `local_rows`, one after the other by the distributed search."""
    from .lookahead import mine_maximal

    kind = tx.schema[key].dataType.simpleString()
    large = [r[0] for r in tx.groupBy(key).count().where(F.col("count") > local_rows).select(key).collect()]

    def work(group: pd.DataFrame) -> pd.DataFrame:
        from .lookahead import set_text

        sets = group.groupby("tid")["item"].agg(set).tolist()
        got = mine_local(sets, minsup)
        return pd.DataFrame([(group[key].iloc[0], set_text(list(s)), len(s), n) for s, n in got.items()], columns=[key, "itemset", "n_items", "support"])

    rest = tx.where(~F.col(key).isin(large) | F.col(key).isNull()) if large else tx
    out = rest.groupBy(key).applyInPandas(work, f"`{key}` {kind}, itemset string, n_items bigint, support bigint")
    for value in large:
        same = F.col(key).eqNullSafe(F.lit(value).cast(kind))
        out = out.unionByName(mine_maximal(tx.where(same).select("tid", "item"), minsup).to_frame().select(F.lit(value).cast(kind).alias(key), "itemset", "n_items", "support"))
    return out
