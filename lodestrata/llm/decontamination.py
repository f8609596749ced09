"""Benchmark decontamination: pigeonhole pieces, exact piece hits, Myers bit-parallel verification.

Texts and test items are compared lower-cased with white space collapsed. An item of n characters may
occur with up to floor(n * RATE) edits. Cut into one piece more than that, one piece must occur unchanged;
all pieces are searched in one pass with an Aho-Corasick automaton, and the neighbourhood of each hit is
verified exactly. Items go to the executors in blocks of at most BLOCK_BYTES of text, one pass per block,
so what is broadcast is bounded whatever the size of the benchmark.

Null and empty texts contain nothing; null and empty items are not searched. Equal items are all reported.
Rows of equal doc_id are searched one by one; those without doc_id are searched too and give rows without it, but
drop_contaminated, which drops by doc_id, keeps them. Empty tables give empty results.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import texts

RATE, BLOCK_BYTES = 0.05, 8 << 20


def normal(text: str) -> str:
    return " ".join(text.lower().split())


def budget(item: str, rate: float = RATE) -> int:
    return int(len(item) * rate)


def cut(item: str, pieces: int) -> list[tuple[int, str]]:
    """(offset, piece) of nearly equal pieces that cover the item."""
    edges = [len(item) * k // pieces for k in range(pieces + 1)]
    return [(a, item[a:b]) for a, b in zip(edges, edges[1:])]


class Pattern:
    """Approximate search for one item with bit-parallel columns of the edit matrix."""

    def __init__(self, item: str):
        self.item, self.n = item, len(item)
        self.full, self.top = (1 << self.n) - 1, 1 << (self.n - 1)
        self.peq: dict[str, int] = {}
        for k, c in enumerate(item):
            self.peq[c] = self.peq.get(c, 0) | 1 << k

    def ends(self, text: str):
        """Yields the distance of the item to the best substring that ends at each position of text."""
        vp, vn, d, full, get = self.full, 0, self.n, self.full, self.peq.get
        for c in text:
            eq = get(c, 0)
            d0 = (((eq & vp) + vp) ^ vp) | eq | vn
            hp, hn = vn | (full & ~(d0 | vp)), d0 & vp
            if hp & self.top:
                d += 1
            elif hn & self.top:
                d -= 1
            hp, hn = (hp << 1) & full, (hn << 1) & full  # a match may begin anywhere
            vp, vn = hn | (full & ~(d0 | hp)), d0 & hp
            yield d

    def best(self, text: str, most: int) -> tuple[int, int] | None:
        """(distance, end) of the best match of at most `most` edits; the first of equals."""
        found = None
        for k, d in enumerate(self.ends(text), 1):
            if d <= most and (found is None or d < found[0]):
                found = (d, k)
                if not d:
                    break
        return found


class Matcher:
    def __init__(self, items: list[tuple[int, str]], rate: float = RATE):
        import ahocorasick

        self.items, self.patterns, self.rate = items, {}, rate
        where: dict[str, list[tuple[int, int]]] = {}
        for k, (_, item) in enumerate(items):
            for offset, piece in cut(item, budget(item, rate) + 1):
                where.setdefault(piece, []).append((k, offset))
        self.automaton = ahocorasick.Automaton()
        for piece, places in where.items():
            self.automaton.add_word(piece, (len(piece), places))
        if where:
            self.automaton.make_automaton()
        self.any = bool(where)

    def matches(self, text: str) -> list[tuple[int, int, int, int]]:
        """(item_id, distance, start, end) of the best occurrence of each item found; offsets in the normal text."""
        best: dict[int, tuple[int, int, int]] = {}
        tried: set[tuple[int, int]] = set()
        for last, (size, places) in self.automaton.iter(text) if self.any else ():
            for k, offset in places:
                if k in best and best[k][0] == 0:
                    continue
                item = self.items[k][1]
                most, begin = budget(item, self.rate), last + 1 - size - offset
                if (k, begin) in tried:
                    continue
                tried.add((k, begin))
                if text.startswith(item, max(begin, 0)) and begin >= 0:
                    best[k] = (0, begin, begin + len(item))
                    continue
                low = max(0, begin - most)
                pattern = self.patterns.get(k) or self.patterns.setdefault(k, Pattern(item))
                found = pattern.best(text[low : begin + len(item) + most], most)
                if found and (k not in best or found[0] < best[k][0]):
                    best[k] = (found[0], max(low, low + found[1] - len(item)), low + found[1])
        return [(self.items[k][0], *v) for k, v in best.items()]


def find(docs: DataFrame, benchmark: DataFrame, rate: float = RATE) -> DataFrame:
    """(doc_id, item_id, distance, start, end): one row per document and item found in it."""
    spark = docs.sparkSession
    items = benchmark.select(F.col("item_id").cast("bigint").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).where("item_id is not null")
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks, out = int(total // (BLOCK_BYTES // 2)) + 1, None
    for block in range(blocks):
        rows = [(r["item_id"], normal(r["text"])) for r in items.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == block).collect()]  # about BLOCK_BYTES / 2
        shared = spark.sparkContext.broadcast([r for r in sorted(rows) if r[1]])

        def work(batches, shared=shared):
            matcher = Matcher(shared.value, rate)
            for b in batches:
                found = [(doc, *m) for doc, t in zip(b.column(0).to_pylist(), b.column(1)) for m in matcher.matches(normal(t.as_py()))]
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found), (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64()))], ["doc_id", "item_id", "distance", "start", "end"])

        part = texts(docs).mapInArrow(work, "doc_id bigint, item_id bigint, distance int, start bigint, end bigint")
        out = part if out is None else out.unionByName(part)
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, rate: float = RATE) -> DataFrame:
    """The documents without a test item, with the columns they came with."""
    hit = find(docs, benchmark, rate).select(F.col("doc_id").alias("hit_id")).distinct()
    return docs.join(hit, docs["doc_id"].cast("bigint") == hit["hit_id"], "left_anti")


def digest(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    return find(docs, benchmark)
