"""Near-duplicate groups: MinHash banding, sequential Bayesian pruning, exact verification.

A document's set holds its distinct 5-word shingles of the text with A-Z lower-cased; words are runs of
bytes other than white space. With fewer words the whole sequence is the one member; without words (or
text) the set is empty and linked with nothing. Documents are linked when 100 * intersection >= 85 * union;
a component's least doc_id stays. Rows of equal doc_id count as one vertex. Rows without doc_id are linked with
nothing and stay (their component_id is null). Empty tables give empty results.

Equal sets are one class from the start, so copies are never compared. Each document is first compared with the
least one of all its buckets, then each bucket's members with its least one (a star, not all pairs). Only members that end in different components are
compared with each other, in blocks of bounded size, so that no pair that shares a bucket is skipped.
"""

from __future__ import annotations

import hashlib
import math
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Rolling, bit_filter, keep, keep_counted, lean, mix64, powers, release, slices, texts, utf8_parts
from .components import components

WORDS, BANDS, ROWS, SEED = 5, 25, 5, 20240229
SIZE = BANDS * ROWS
BATCH, MISS = 25, 1e-6
PERCENT = 85
BAND_BITS = 31
BLOCK, BLOCK_BYTES = 500, 8 << 20
SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWERED = np.arange(256, dtype=np.uint8)
LOWERED[65:91] += 32
STEP = powers(0xD6E8FEB86659FD93, WORDS + 1)[1:]
SEGMENT = 1 << 20


def word_hashes(block: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and for each bound (document begin) the number of words before it."""
    block = LOWERED[block]
    word = ~SPACE[block]
    cut = np.zeros(len(block) + 1, bool)
    cut[bounds] = True
    before = np.zeros(len(block), bool)
    before[1:] = word[:-1]
    starts = np.flatnonzero(word & (~before | cut[:-1]))
    after = np.zeros(len(block), bool)
    after[:-1] = word[1:]
    ends = np.flatnonzero(word & (~after | cut[1:])) + 1
    h = mix64(Rolling(block).of(starts, ends) + (ends - starts).astype(np.uint64) * np.uint64(0x9FB21C651E98DF25))
    return h, np.searchsorted(starts, bounds)


def _long_text(block: np.ndarray) -> np.ndarray:
    """Word hashes of one long text, in pieces that end at white space."""
    out, at = [], 0
    while at < len(block):
        end = min(len(block), at + SEGMENT)
        while end < len(block):
            space = np.flatnonzero(SPACE[block[at:end]])
            if len(space):
                end = at + int(space[-1]) + 1
                break
            end = min(len(block), end + SEGMENT)
        out.append(word_hashes(block[at:end], np.array([0, end - at]))[0])
        at = end
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def shingle_sets(offsets: np.ndarray, data: np.ndarray, lo: int, hi: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each document lo..hi-1."""
    begin = offsets[lo]
    block, bounds = data[begin : offsets[hi]], offsets[lo : hi + 1] - begin
    if hi == lo + 1 and len(block) > SEGMENT:
        h = _long_text(block)
        at = np.array([0, len(h)])
    else:
        h, at = word_hashes(block, bounds)
    grams = np.zeros(max(0, len(h) - WORDS + 1), np.uint64)
    for k in range(WORDS):
        grams += h[k : k + len(grams)] * STEP[k]
    mix64(grams)
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        if b - a >= WORDS:
            out.append(np.unique(grams[a : b - WORDS + 1]))
        elif b > a:
            short = (h[a:b] * STEP[: b - a]).sum(dtype=np.uint64, keepdims=True) + np.uint64(b - a)
            out.append(mix64(short))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


@lru_cache(1)
def _functions() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(SEED)
    return rng.integers(0, 1 << 63, SIZE, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, SIZE, dtype=np.uint64)


def signature(members: np.ndarray) -> np.ndarray:
    a, b = _functions()
    least = np.full(SIZE, np.iinfo(np.uint64).max, np.uint64)
    for lo in range(0, len(members), 512):
        np.minimum(least, (members[lo : lo + 512, None] * a + b).min(0), out=least)
    return (least >> np.uint64(32)).astype("<u4")


def sketch(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, set_digest, signature); the last two are null for empty sets."""

    def work(batches):
        for batch in batches:
            offsets, data = utf8_parts(batch.column(1))
            for lo, hi in slices(offsets):
                sets = shingle_sets(offsets, data, lo, hi)
                columns = [
                    batch.column(0)[lo:hi],
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets], pa.binary()),
                    pa.array([signature(s).tobytes() if len(s) else None for s in sets], pa.binary()),
                ]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "n_shingles", "set_digest", "signature"])

    return texts(docs).mapInArrow(lean(work), "doc_id bigint, n_shingles bigint, set_digest binary, signature binary")


def band_rows(reps: DataFrame) -> DataFrame:
    """(bucket, doc_id): one row per band; the low bits of a bucket are its band."""

    def work(batches):
        for b in batches:
            if not len(b):
                continue
            sig = np.frombuffer(b"".join(b.column(1).to_pylist()), "<u4").reshape(-1, BANDS, ROWS).astype(np.uint64)
            key = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0xA24BAED4963EE407), sig.shape[:2]).copy()
            for r in range(ROWS):
                key = mix64(key * np.uint64(31) + sig[:, :, r])
            key = (key & ~np.uint64(BAND_BITS)) | np.arange(BANDS, dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([pa.array(key.reshape(-1).view(np.int64)), pa.array(np.repeat(b.column(0).to_numpy(), BANDS))], ["bucket", "doc_id"])

    return reps.select("doc_id", "signature").mapInArrow(work, "bucket bigint, doc_id bigint")


@lru_cache(8)
def least_matches(percent: int = PERCENT, miss: float = MISS) -> list[tuple[int, int]]:
    """(hashes seen, matches needed): below, the posterior of similarity >= percent/100 is under `miss`.

    With a uniform prior the posterior after m of n matches is Beta(m+1, n-m+1); its upper tail at t is
    the chance of at most m successes in n+1 trials of chance t.
    """
    t, out = percent / 100, []
    for n in range(BATCH, SIZE + 1, BATCH):
        total, m = 0.0, -1
        while total < miss:
            m += 1
            total += math.comb(n + 1, m) * t**m * (1 - t) ** (n + 1 - m)
        out.append((n, m))
    return out


def survivors(a: np.ndarray, b: np.ndarray, percent: int) -> np.ndarray:
    """Row numbers of the signature pairs that no batch of hashes rules out."""
    alive, seen = np.arange(len(a)), np.zeros(len(a), np.int64)
    begin = 0
    for n, need in least_matches(percent):
        if not len(alive):
            break
        seen = seen + (a[alive, begin:n] == b[alive, begin:n]).sum(1)
        good = seen >= need
        alive, seen, begin = alive[good], seen[good], n
    return alive


def beside(pairs: DataFrame, values: DataFrame, column: str) -> DataFrame:
    """(a, b, x, y): the pairs with the values of both members. Both joins use one exchange of the values."""
    left, right = values.select(F.col("doc_id").alias("a"), F.col(column).alias("x")), values.select(F.col("doc_id").alias("b"), F.col(column).alias("y"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y")


def prune(pairs: DataFrame, reps: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) that survive the sequential test on signatures."""

    def work(batches):
        for batch in batches:
            if not len(batch):
                continue
            x, y = (np.frombuffer(b"".join(batch.column(k).to_pylist()), "<u4").reshape(-1, SIZE) for k in (2, 3))
            alive = pa.array(survivors(x, y, percent))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(alive), batch.column(1).take(alive)], ["a", "b"])

    return beside(pairs, reps.select("doc_id", "signature"), "signature").mapInArrow(work, "a bigint, b bigint")


def full_sets(wanted: DataFrame, docs: DataFrame, n: int) -> DataFrame:
    """(doc_id, members): the full sets of the wanted documents, made again from their texts.

    A bitmap (about 16 bits a document, at most 32 MB) lets few other documents through; a join drops them.
    """
    maybe = texts(docs).withColumn("slot", F.xxhash64("doc_id"))
    bits = min(1 << 28, max(1 << 20, 1 << (16 * n).bit_length()))
    packed = docs.sparkSession.sparkContext.broadcast(bit_filter(wanted, "doc_id", bits))

    def sets(batches):
        bitmap = packed.value
        for batch in batches:
            slot = batch.column(2).to_numpy() % (len(bitmap) * 8)
            batch = batch.filter(pa.array((bitmap[slot >> 3] >> (slot & 7).astype(np.uint8)) & 1 == 1))
            offsets, data = utf8_parts(batch.column(1))
            for lo, hi in slices(offsets):
                yield pa.RecordBatch.from_arrays([batch.column(0)[lo:hi], pa.array([s.tobytes() for s in shingle_sets(offsets, data, lo, hi)], pa.binary())], ["doc_id", "members"])

    return maybe.mapInArrow(lean(sets), "doc_id bigint, members binary")


def verify(pairs: DataFrame, docs: DataFrame, percent: int, n_pairs: int) -> DataFrame:
    """Links (a, b) among the pairs, decided on the full sets."""

    def compare(batches):
        for batch in batches:
            good = []
            for x, y in zip(batch.column(2), batch.column(3)):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                good.append(both > 0 and 100 * both >= percent * (len(x) + len(y) - both))
            good = pa.array(good, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(good), batch.column(1).filter(good)], ["a", "b"])

    full = full_sets(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")), docs, 2 * n_pairs)
    return beside(pairs, full, "members").mapInArrow(lean(compare), "a bigint, b bigint")


def linked(candidates: DataFrame, docs: DataFrame, percent: int) -> DataFrame:
    stored, seen = keep_counted(candidates, "candidates", n=F.count(F.lit(1)))
    return keep(verify(stored, docs, percent, seen["n"]), "near-links")


def first_together(x: np.ndarray, y: np.ndarray, band: int) -> np.ndarray:
    """Of signature pairs: is `band` the first one that they share?"""
    same = (x.reshape(len(x), BANDS, ROWS)[:, : band + 1] == y.reshape(len(y), BANDS, ROWS)[:, : band + 1]).all(2)
    return same[:, band] & ~same[:, :band].any(1)


def partners(k: int, band: int, root: np.ndarray, sig: np.ndarray, left: np.ndarray, right: np.ndarray, percent: int) -> np.ndarray:
    """Members that member k has to be compared with in this band: of other roots, on the right side, not met in an
    earlier band, and not ruled out by the signatures."""
    rest = np.flatnonzero(right & (root != root[k]) & ((np.arange(len(root)) > k) | ~left))
    if len(rest):
        rest = rest[survivors(np.broadcast_to(sig[k], (len(rest), SIZE)), sig[rest], percent)]
    if len(rest):
        rest = rest[first_together(np.broadcast_to(sig[k], (len(rest), SIZE)), sig[rest], band)]
    return rest


def open_in_block(band: int, root: np.ndarray, sig: np.ndarray, left: np.ndarray, right: np.ndarray, percent: int) -> np.ndarray:
    """Row numbers of the members that have someone to be compared with on their full sets."""
    hit = np.zeros(len(root), bool)
    for k in np.flatnonzero(left).tolist():
        rest = partners(k, band, root, sig, left, right, percent)
        hit[rest] = True
        hit[k] |= len(rest) > 0
    return np.flatnonzero(hit)


def link_in_block(band: int, ids: np.ndarray, root: np.ndarray, sig: np.ndarray, sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Links between members of different roots, `left` ones against `right` ones; at most one per two roots.

    The sets are coded as small numbers so that one is compared with many at once. Roots that a link joins
    are one from then on.
    """
    _, code = np.unique(np.concatenate(sets), return_inverse=True) if len(sets) else (None, np.zeros(0, int))
    sizes = np.array([len(s) for s in sets])
    begin = np.cumsum(sizes) - sizes
    marked, root, out = np.zeros(int(code.max(initial=-1)) + 1, bool), root.copy(), []
    for k in np.flatnonzero(left).tolist():
        rest = partners(k, band, root, sig, left, right, percent)
        if not len(rest):
            continue
        own = code[begin[k] : begin[k] + sizes[k]]
        marked[own] = True
        n = sizes[rest]
        at = np.repeat(begin[rest] - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
        both = np.add.reduceat(marked[code[at]].astype(np.int64), np.cumsum(n) - n)
        marked[own] = False
        for j in rest[100 * both >= percent * (sizes[k] + n - both)].tolist():
            if root[j] != root[k]:
                out.append((int(min(ids[k], ids[j])), int(max(ids[k], ids[j]))))
                root[root == root[j]] = root[k]
    return out


def in_blocks(members: DataFrame, parts, values: list[str], work, schema: str) -> DataFrame:
    """Deals each bucket's members into `parts` parts; every two parts meet in a group of their own, so that memory
    stays bounded and no pair is left out. work(bucket, part == i, part == j, batches) yields batches for a group.

    members (bucket, doc_id, …values); batches have the columns bucket, i, j, own, doc_id, …values.
    """
    own = F.pmod(F.xxhash64("doc_id"), "g").cast("int")
    dealt = members.withColumn("g", parts.cast("int")).select("bucket", "doc_id", *values, own.alias("own"), F.explode(F.sequence(F.lit(0), F.col("g") - 1)).alias("other"))
    dealt = dealt.select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "doc_id", *values)
    n = int(members.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = dealt.repartition(n, "bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "doc_id")

    def run(batches):
        for (bucket, i, j), parts in _runs(batches):
            own = np.concatenate([p.column(3).to_numpy() for p in parts])
            yield from work(bucket, own == i, own == j, parts)

    return dealt.mapInArrow(lean(run), schema)


def _runs(batches):
    """(key, batches) of the rows that agree in the first three columns."""
    key, parts = None, []
    for batch in batches:
        if not len(batch):
            continue
        keys = np.stack([batch.column(k).to_numpy() for k in range(3)])
        ends = np.append(np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(0)) + 1, len(batch))
        begin = 0
        for end in ends.tolist():
            own = tuple(keys[:, begin].tolist())
            if own != key and parts:
                yield key, parts
                parts = []
            key = own
            parts.append(batch.slice(begin, end - begin))
            begin = end
    if parts:
        yield key, parts


def _column(parts: list, k: int) -> np.ndarray:
    return np.concatenate([p.column(k).to_numpy() for p in parts])


def _signatures(parts: list, k: int) -> np.ndarray:
    return np.frombuffer(b"".join(x for p in parts for x in p.column(k).to_pylist()), "<u4").reshape(-1, SIZE)


def compare_blocks(members: DataFrame, reps: DataFrame, docs: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) between members of one bucket and different roots. members (bucket, doc_id, root, n).

    Blocks of signatures come first and say who has to be compared at all; only their full sets are shuffled.
    A pair is compared in the first band that it shares.
    """

    def find(bucket, left, right, parts):
        ids, root, sig = _column(parts, 4), _column(parts, 5), _signatures(parts, 6)
        hit = open_in_block(bucket & BAND_BITS, root, sig, left, right, percent)
        if len(hit):
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(hit), bucket)), pa.array(ids[hit]), pa.array(root[hit])], ["bucket", "doc_id", "root"])

    def link(bucket, left, right, parts):
        ids, root, sig = _column(parts, 4), _column(parts, 5), _signatures(parts, 6)
        sets = [np.frombuffer(x, np.uint64) for p in parts for x in p.column(7).to_pylist()]
        links = link_in_block(bucket & BAND_BITS, ids, root, sig, sets, left, right, percent)
        if links:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*links)], ["a", "b"])

    carried = members.join(reps, "doc_id")
    asked = in_blocks(carried, F.ceil(F.col("n") / BLOCK), ["root", "signature"], find, "bucket bigint, doc_id bigint, root bigint")
    asked, seen = keep_counted(asked.distinct(), "open-members", n=F.count(F.lit(1)))
    if not seen["n"]:
        return asked.select(F.col("doc_id").alias("a"), F.col("root").alias("b")).limit(0)
    sized = asked.join(reps, "doc_id")
    parts = sized.groupBy("bucket").agg(F.greatest(F.ceil(F.count(F.lit(1)) / BLOCK), F.ceil(F.sum("n_shingles") * 8 / BLOCK_BYTES)).alias("parts"))
    full = full_sets(asked.select("doc_id"), docs, seen["n"])
    whole = sized.join(parts, "bucket").join(full, "doc_id")
    return in_blocks(whole, F.col("parts"), ["root", "signature", "members"], link, "a bigint, b bigint").distinct()


def with_roots(rest: DataFrame, roots: DataFrame) -> DataFrame:
    """(bucket, doc_id, root) of the rows (bucket, doc_id). A document is joined once, with all its buckets."""
    held = rest.groupBy("doc_id").agg(F.collect_list("bucket").alias("buckets"))
    rooted = held.join(roots.select(F.col("member").alias("doc_id"), "root"), "doc_id", "left")
    return rooted.select(F.explode("buckets").alias("bucket"), "doc_id", F.coalesce("root", "doc_id").alias("root"))


def groups(docs: DataFrame, percent: int = PERCENT, star_rounds: int = 4) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row of docs."""
    spark = docs.sparkSession
    sketched = keep(sketch(docs), "sketches")
    named = sketched.where("n_shingles > 0 and doc_id is not null")
    classes = keep(named.groupBy("set_digest").agg(F.min("doc_id").alias("rep")), "classes")
    reps = named.join(classes.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi")
    reps = keep(reps.select("doc_id", "signature", "n_shingles"), "representatives")
    bands = band_rows(reps)
    buckets = bands.groupBy("bucket").agg(F.min("doc_id").alias("pivot"), F.count(F.lit(1)).alias("n")).where("n > 1")
    members = keep(bands.join(buckets, "bucket"), "buckets")
    release(spark)
    # a document's least pivot first: in a group of near copies that links most, and the loop compares what it leaves open
    pairs = members.where("doc_id <> pivot").groupBy(F.col("doc_id").alias("b")).agg(F.min("pivot").alias("a")).select("a", "b")
    links = linked(prune(pairs, reps, percent), docs, percent)
    roots = components(links)
    release(spark)
    rest = members.select("bucket", "doc_id")
    for step in range(star_rounds + 1):
        # members that were not yet compared with their bucket's, in buckets where they lie in more than one component
        rooted = with_roots(rest, roots)
        alike = [F.sum(F.xxhash64("doc_id", F.lit(seed)).cast("decimal(38,0)")).alias(f"h{seed}") for seed in (1, 2)]
        open_ = rooted.groupBy("bucket").agg(F.min("root").alias("r0"), F.max("root").alias("r1"), F.min("doc_id").alias("pivot"), F.count(F.lit(1)).alias("n"), *alike).where("r0 <> r1")
        # buckets with the same members, as copies have in most bands, are compared once, in the least band
        band = F.col("bucket").bitwiseAND(BAND_BITS)
        open_ = open_.groupBy("n", "h1", "h2").agg(F.min(F.struct(band, "bucket", "pivot")).alias("b")).select("b.bucket", "b.pivot", "n")
        rest, seen = keep_counted(rooted.join(open_, "bucket"), "open-buckets", rows=F.count(F.lit(1)), others=F.coalesce(F.sum(F.col("n") - 1), F.lit(0)))
        if not seen["rows"]:
            break
        last = step == star_rounds or seen["others"] <= BLOCK * seen["rows"]
        if last:
            more = keep(compare_blocks(rest.select("bucket", "doc_id", "root", "n"), reps, docs, percent), "near-links")
        else:
            heads = rest.where("doc_id = pivot").select("bucket", F.col("root").alias("head_root")).distinct()
            pairs = rest.where("doc_id <> pivot").join(heads, "bucket").where("root <> head_root").select(F.col("pivot").alias("a"), F.col("doc_id").alias("b")).distinct()
            more = linked(prune(pairs, reps, percent), docs, percent)
        links = links.unionByName(more)
        roots = components(links)
        release(spark)
        if last:
            break
        rest = rest.where("doc_id <> pivot").select("bucket", "doc_id")
    rooted = classes.join(roots, classes["rep"] == roots["member"], "left").select("set_digest", F.coalesce("root", "rep").alias("component_id"))
    return sketched.select("doc_id", "n_shingles", "set_digest").join(rooted, "set_digest", "left").select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))


def drop_near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """One document of each group stays, with the columns it came with."""
    losers = groups(docs, percent).where("doc_id <> component_id").select(F.col("doc_id").alias("loser_id")).distinct()
    return docs.join(losers, docs["doc_id"].cast("bigint") == losers["loser_id"], "left_anti")


def digest(docs: DataFrame) -> DataFrame:
    return groups(docs).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))
