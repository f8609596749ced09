"""Toxicity: a linear-chain conditional random field tags toxic tokens; marginals give scores and spans.

Token labels come from labelled documents: a word is suspect if it is in at least MIN_DOCS toxic documents
of the sample and its share among toxic documents is far above its share among clean ones; a token is
toxic if it is a suspect word in a toxic document. The field has two states, features of the word itself
(hashed word, beginnings, ending) and transitions; it is fitted by its exact gradient from forward-backward
passes. The document score is a logistic function of the expected number of toxic tokens and the largest
marginal, fitted on document labels weighted to the shares of the classes among all of them. At most 2 * SAMPLE labelled documents outside the held-out fold and
TOKENS of their tokens are used. Scores use every token of the whole text.

Null and empty texts have no tokens and get the score of a text without toxic tokens. Without labels of
both classes all scores are the prior. Rows without doc_id are scored and belong to no fold, but their labels
can't be found. Rows of equal doc_id are scored one by one. Empty tables give empty results.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keep, lean, slices, texts, utf8_parts
from .labelled import class_counts, class_weights, held_out, sampled_texts

SAMPLE, TOKENS, THRESHOLD = 3000, 1 << 20, 0.5
BUCKETS, MIN_DOCS, MIN_RATIO = 1 << 17, 3, 12.0
ROUNDS, INNER_FOLDS = (22, 44, 66), 5
CHUNK, LANE = 128, 64
WORD = re.compile(r"[^\W\d_]+")
_CACHE_LIMIT = 400_000


def features_of(word: str) -> list[int]:
    keys = [f"w:{word}", f"e:{word[-3:]}", "any"] + [f"b{k}:{word[:k]}" for k in (4, 6, 8) if len(word) > k]
    return [zlib.crc32(k.encode()) % BUCKETS for k in keys]


def words_of(text: str) -> list[str]:
    return WORD.findall(text.lower())


class Field:
    """weights: emission of the toxic state by feature; moves[i, j]: log potential of i -> j; start[i]."""

    def __init__(self, weights: np.ndarray, moves: np.ndarray, start: np.ndarray, link: np.ndarray):
        self.weights, self.moves, self.start, self.link = weights, moves, start, link
        self._known: dict[str, float] = {}

    def __getstate__(self):
        return self.__dict__ | {"_known": {}}

    def emissions(self, words: list[str]) -> np.ndarray:
        known = self._known
        if len(known) > _CACHE_LIMIT:
            known.clear()
        for w in set(words).difference(known):
            known[w] = float(self.weights[features_of(w)].sum())
        return np.fromiter(map(known.__getitem__, words), float, len(words))

    def marginals(self, u: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Chance of the toxic state for each token; `first` marks tokens that begin a text."""
        return chain_marginals(u, first, self.moves, self.start)

    def document(self, expected: np.ndarray, largest: np.ndarray) -> np.ndarray:
        z = self.link[0] + self.link[1] * np.log1p(expected) + self.link[2] * largest
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def chain_marginals(u: np.ndarray, first: np.ndarray, moves: np.ndarray, start: np.ndarray, lane: int = LANE) -> np.ndarray:
    """Exact forward-backward over many chains in a row, by a two-level scan: lanes of tokens side by side.

    Step t has the matrix moves * emission; a token that begins a text has equal rows, which cuts the chain.
    Products within lanes are taken in lockstep, the lane products in turn, then lanes again. Both directions
    carry only the odds of the toxic state; all arrays are one-dimensional, a step of all lanes each.
    """
    n = len(u)
    if not n:
        return np.zeros(0)
    lanes = -(-n // lane)
    pad = lanes * lane - n
    e = np.exp(np.clip(np.concatenate([u, np.zeros(pad)]), -60, 60)).reshape(lanes, lane).T.copy()
    cut = np.concatenate([first, np.ones(pad, bool)]).reshape(lanes, lane).T.copy()
    (a00, a01), (a10, a11) = np.exp(moves - moves.max()).tolist()
    s0, s1 = np.exp(start - start.max()).tolist()
    # product of a lane's matrices (b00 b01; b10 b11)
    b00, b01, b10, b11 = np.ones(lanes), np.zeros(lanes), np.zeros(lanes), np.ones(lanes)
    for t in range(lane):
        k = cut[t]
        m00, m01, m10, m11 = np.where(k, s0, a00), np.where(k, s1, a01) * e[t], np.where(k, s0, a10), np.where(k, s1, a11) * e[t]
        b00, b01, b10, b11 = b00 * m00 + b01 * m10, b00 * m01 + b01 * m11, b10 * m00 + b11 * m10, b10 * m01 + b11 * m11
        scale = 1 / (b00 + b01 + b10 + b11)
        b00, b01, b10, b11 = b00 * scale, b01 * scale, b10 * scale, b11 * scale
    rows = list(zip(b00.tolist(), b01.tolist(), b10.tolist(), b11.tolist()))
    into, out_of, x, y = np.empty((2, lanes)), np.empty((2, lanes)), 0.5, 0.5
    for k, (p, q, r, w) in enumerate(rows):
        into[0, k], into[1, k] = x, y
        x, y = x * p + y * r, x * q + y * w
        x, y = x / (x + y), y / (x + y)
    x = y = 0.5
    for k in range(lanes - 1, -1, -1):
        out_of[0, k], out_of[1, k] = x, y
        p, q, r, w = rows[k]
        x, y = p * x + q * y, r * x + w * y
        x, y = x / (x + y), y / (x + y)
    forward, v0, v1 = np.empty((lane, lanes)), *into
    for t in range(lane):
        k = cut[t]
        v0, v1 = np.where(k, s0, v0 * a00 + v1 * a10), np.where(k, s1, v0 * a01 + v1 * a11) * e[t]
        scale = 1 / (v0 + v1)
        v0, v1 = v0 * scale, v1 * scale
        forward[t] = v1
    out, v0, v1 = np.empty((lane, lanes)), *out_of
    for t in range(lane - 1, -1, -1):
        hit, miss = forward[t] * v1, (1 - forward[t]) * v0
        out[t] = hit / (hit + miss)
        k, w1 = cut[t], e[t] * v1
        to_cut = s0 * v0 + s1 * w1
        v0, v1 = np.where(k, to_cut, a00 * v0 + a01 * w1), np.where(k, to_cut, a10 * v0 + a11 * w1)
        scale = 1 / (v0 + v1)
        v0, v1 = v0 * scale, v1 * scale
    return out.T.reshape(-1)[:n]


class Sample:
    """Labelled documents with words as numbers: `ids` of all documents in a row, cut at `at`; `words` by number."""

    def __init__(self, docs):
        number: dict[str, int] = {}
        labels, parts = [], []
        for label, words in docs:
            labels.append(int(label))
            parts.append(np.fromiter((number.setdefault(w, len(number)) for w in words), np.int32, len(words)))
        self.labels, self.words = np.array(labels, np.int64), list(number)
        self.at = np.cumsum([0, *map(len, parts)])
        self.ids = np.concatenate(parts) if parts else np.zeros(0, np.int32)

    def __len__(self) -> int:
        return len(self.labels)

    def document(self, k: int) -> np.ndarray:
        return self.ids[self.at[k] : self.at[k + 1]]

    def of(self, rows: np.ndarray) -> Sample:
        """Some of the documents, with the same words."""
        out = Sample(())
        parts = [self.document(k) for k in rows.tolist()]
        out.labels, out.words = self.labels[rows], self.words
        out.at = np.cumsum([0, *map(len, parts)])
        out.ids = np.concatenate(parts) if parts else self.ids[:0]
        return out

    def suspects(self) -> np.ndarray:
        """Per word: is its document share far higher among toxic documents?"""
        n = np.bincount(self.labels, minlength=2) + 1
        seen = np.zeros((2, len(self.words)))
        for k, label in enumerate(self.labels.tolist()):
            seen[label, np.unique(self.document(k))] += 1
        return (seen[1] >= MIN_DOCS) & (seen[1] / n[1] >= MIN_RATIO * (seen[0] + 0.25) / n[0])


class Trainer:
    """Gradient steps on the field's likelihood over a sample; chains are cut into stretches of CHUNK tokens."""

    def __init__(self, docs: Sample, rate: float = 0.45, ridge: float = 2e-6):
        self.rate, self.ridge, self.step = rate, ridge, 0
        cells = [features_of(w) for w in docs.words]
        self.n_words = len(cells)
        self.cell_word = np.repeat(np.arange(len(cells)), [len(c) for c in cells])
        self.cell = np.array([c for own in cells for c in own], np.int64)
        hot, chains, tags = docs.suspects(), [], []
        for d, label in enumerate(docs.labels.tolist()):
            own = docs.document(d)
            for k in range(0, len(own), CHUNK):
                part = own[k : k + CHUNK]
                chains.append(np.pad(part, (0, CHUNK - len(part)), constant_values=-1))
                tags.append(np.pad(hot[part] & bool(label), (0, CHUNK - len(part))))
        # a position of all chains each
        self.x = np.array(chains, np.int32).reshape(-1, CHUNK).T.copy()
        self.y = np.array(tags, bool).reshape(-1, CHUNK).T.copy()
        self.live = self.x >= 0
        self.tokens = max(1, int(self.live.sum()))
        both = self.live[1:]
        self.seen = np.bincount((self.y[:-1] * 2 + self.y[1:])[both], minlength=4).reshape(2, 2).astype(float)
        # parameters: emission cells, moves (2 x 2), start of the toxic state
        self.weights, self.moves, self.start = np.zeros(BUCKETS), np.array([[0.0, -4.0], [0.0, -4.0]]), np.array([0.0, -4.0])
        self.state = [np.zeros_like(v) for v in (self.weights, self.moves, self.start) for _ in range(2)]

    def run(self, rounds: int) -> None:
        for _ in range(rounds):
            self.step += 1
            u = np.bincount(self.cell_word, self.weights[self.cell], self.n_words)
            p, pair = _lockstep(np.where(self.live, u[self.x], 0.0), self.live, self.moves, self.start)
            rest = np.where(self.live, p - self.y, 0.0)
            of_word = np.bincount(self.x[self.live], rest[self.live], self.n_words)
            scale = 50 / self.tokens
            g = np.bincount(self.cell, of_word[self.cell_word], BUCKETS) * scale + self.ridge * self.weights * 50
            gm, gs = (pair - self.seen) * scale, np.array([0.0, rest[0].sum() * scale])
            for k, (v, grad) in enumerate(((self.weights, g), (self.moves, gm), (self.start, gs))):
                m1, m2 = self.state[2 * k], self.state[2 * k + 1]
                m1 *= 0.9
                m1 += 0.1 * grad
                m2 *= 0.99
                m2 += 0.01 * grad**2
                v -= self.rate * (m1 / (1 - 0.9**self.step)) / (np.sqrt(m2 / (1 - 0.99**self.step)) + 1e-6)

    def field(self) -> Field:
        return Field(self.weights.copy(), self.moves.copy(), self.start.copy(), np.zeros(3))


def summaries(field: Field, docs: Sample) -> np.ndarray:
    """Per document: 1, log of the expected number of toxic tokens plus one, the largest marginal."""
    cells = [features_of(w) for w in docs.words]
    u = np.bincount(np.repeat(np.arange(len(cells)), [len(c) for c in cells]), field.weights[np.array([c for own in cells for c in own], np.int64)], len(cells)) if cells else np.zeros(0)
    sizes = np.diff(docs.at)
    first = np.zeros(len(docs.ids), bool)
    first[docs.at[:-1][sizes > 0]] = True
    p = field.marginals(u[docs.ids], first)
    owner, largest = np.repeat(np.arange(len(docs)), sizes), np.zeros(len(docs))
    np.maximum.at(largest, owner, p)
    return np.column_stack([np.ones(len(docs)), np.log1p(np.bincount(owner, p, len(docs))), largest])


def chosen_rounds(docs: Sample, weight: np.ndarray) -> int:
    """The number of rounds of ROUNDS that ranks an inner fold of the sample best, fitted on its other documents."""
    inner = np.arange(len(docs)) % INNER_FOLDS == 0
    rest, own = docs.of(np.flatnonzero(~inner)), docs.of(np.flatnonzero(inner))
    if len(set(rest.labels.tolist())) < 2 or len(set(own.labels.tolist())) < 2:
        return ROUNDS[0]
    trainer, best = Trainer(rest), (-1.0, ROUNDS[0])
    for rounds in ROUNDS:
        trainer.run(rounds - trainer.step)
        field = trainer.field()
        link = _logistic(summaries(field, rest), rest.labels, weight[~inner])
        z = summaries(field, own) @ link
        rank = np.argsort(np.argsort(z, kind="stable"), kind="stable") + 1
        n1 = int(own.labels.sum())
        area = (rank[own.labels == 1].sum() - n1 * (n1 + 1) / 2) / (n1 * (len(own) - n1))
        best = max(best, (area, -rounds))
    return abs(best[1])


def fit_field(docs, rounds: int | None = None, counts: tuple[int, int] | None = None) -> Field:
    """docs: (label, words), at most once through; counts: how many labelled documents of each class they stand for.

    Without `rounds`, their number is chosen on an inner fold of docs.
    """
    docs = Sample(docs)
    toxic, weight = int(docs.labels.sum()), class_weights(docs.labels, counts)
    prior = (toxic + 0.5) / (len(docs) + 1)
    if not 0 < toxic < len(docs):
        return Field(np.zeros(BUCKETS), np.zeros((2, 2)), np.array([0.0, -8.0]), np.array([np.log(prior / (1 - prior)), 0.0, 0.0]))
    trainer = Trainer(docs)
    trainer.run(rounds or chosen_rounds(docs, weight))
    field = trainer.field()
    field.link = _logistic(summaries(field, docs), docs.labels, weight)
    return field


def _lockstep(e: np.ndarray, live: np.ndarray, moves: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Marginals of the toxic state and expected transitions of equally long, padded chains; a row per position.

    Forward and backward messages are kept as odds of the toxic state.
    """
    n, rows = e.shape
    (a00, a01), (a10, a11) = np.exp(moves).tolist()
    em = np.exp(np.clip(e, -30, 30))
    odds, r = np.empty((n, rows)), np.exp(start[1] - start[0]) * em[0]
    odds[0] = r
    for t in range(1, n):
        r = np.where(live[t], em[t] * (a01 + a11 * r) / (a00 + a10 * r), r)
        odds[t] = r
    p, q, pair = np.empty((n, rows)), np.ones(rows), np.zeros(4)
    for t in range(n - 1, -1, -1):
        both = odds[t] * q
        p[t] = both / (1 + both)
        if t:
            w, r, on = em[t] * q, odds[t - 1], live[t]
            z = on / (a00 + a01 * w + r * (a10 + a11 * w))
            pair += (a00 * z.sum(), a01 * (w * z).sum(), a10 * (r * z).sum(), a11 * (r * w * z).sum())
            q = np.where(on, (a10 + a11 * w) / (a00 + a01 * w), q)
    return p, pair.reshape(2, 2)


def _logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 0.05) -> np.ndarray:
    beta = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        grad = x.T @ (weight * (p - y)) + ridge * beta
        hess = (x * (weight * p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(beta))
        beta -= np.linalg.solve(hess, grad)
    return beta


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", bound: int = SAMPLE) -> Field:
    rows = sampled_texts(docs, labels, label, bound)

    def tokens(batches):
        for b in batches:
            words = [words_of(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array([" ".join(w) for w in words], pa.string())], ["doc_id", "label", "words"])

    got = rows.select("doc_id", "text", "label").mapInArrow(tokens, "doc_id bigint, label int, words string")
    return fit_field(_bounded(keep(got, "labelled-words")), counts=class_counts(labels, label))


def _bounded(rows: DataFrame):
    """(label, words) in hash order until TOKENS, the bound on what the driver keeps, is reached; then no shorter documents either.

    Only a text that alone has over TOKENS / 16 tokens is passed over if it does not fit, so that it does not end the sample.
    The sizes (at most 2 * SAMPLE rows) come first; only the texts within the bound follow.
    """
    n = F.when(F.col("words") == "", 0).otherwise(F.size(F.split("words", " ")))
    sizes = rows.select(F.xxhash64("doc_id").alias("h"), "doc_id", n.alias("n")).collect()
    wanted, total = [], 0
    for r in sorted(sizes, key=lambda r: (r["h"], r["doc_id"])):
        if total + r["n"] > TOKENS:
            if r["n"] > TOKENS // 16:
                continue
            break
        total += r["n"]
        wanted.append((r["doc_id"],))
    inside = rows.sparkSession.createDataFrame(wanted, "doc_id bigint")
    found = rows.join(F.broadcast(inside), "doc_id", "left_semi").select("doc_id", "label", "words").toArrow()
    order = {doc: k for k, (doc,) in enumerate(wanted)}
    place = np.argsort([order[d] for d in found.column(0).to_pylist()], kind="stable")
    label, words = found.column(1), found.column(2)
    for k in place.tolist():
        yield label[k].as_py(), words[k].as_py().split()


def score(docs: DataFrame, field: Field, with_spans: bool = False) -> DataFrame:
    """(doc_id, score, n_toxic[, spans]); spans (start, end) are code-point offsets of runs of toxic tokens."""
    shared = docs.sparkSession.sparkContext.broadcast(field)

    def work(batches):
        model = shared.value
        for b in batches:
            offsets, _ = utf8_parts(b.column(1))
            for lo, hi in slices(offsets):
                raw = b.column(1)[lo:hi].to_pylist()
                words = [words_of(t) for t in raw]
                sizes = np.array([len(w) for w in words])
                flat = [w for own in words for w in own]
                begin = np.cumsum(sizes) - sizes
                first = np.zeros(len(flat), bool)
                first[begin[sizes > 0]] = True
                p = model.marginals(model.emissions(flat), first)
                owner = np.repeat(np.arange(len(raw)), sizes)
                expected, largest = np.bincount(owner, p, len(raw)), np.zeros(len(raw))
                np.maximum.at(largest, owner, p)
                columns = [b.column(0)[lo:hi], pa.array(model.document(expected, largest), pa.float64()), pa.array(np.bincount(owner, p >= 0.5, len(raw)).astype(np.int64))]
                if with_spans:
                    spans = [_spans(t, p[a : a + n] >= 0.5) for t, a, n in zip(raw, begin.tolist(), sizes.tolist())]
                    columns.append(pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))))
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "score", "n_toxic"] + ["spans"] * with_spans)

    return texts(docs).mapInArrow(lean(work), "doc_id bigint, score double, n_toxic bigint" + ", spans array<struct<start: bigint, end: bigint>>" * with_spans)


def _spans(text: str, hit: np.ndarray) -> list[dict]:
    if not hit.any():
        return []
    if len(lowered := text.lower()) != len(text):
        lowered = "".join(c.lower() if len(c.lower()) == 1 else c for c in text)
    places, out, before = [m.span() for m in WORD.finditer(lowered)], [], False
    for (a, z), bad in zip(places, hit.tolist()):
        if bad and before:
            out[-1]["end"] = z
        elif bad:
            out.append({"start": a, "end": z})
        before = bad
    return out


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents scored below the threshold, with the columns they came with."""
    rejected = score(docs, fit(docs, labels)).where(F.col("score") >= threshold).select(F.col("doc_id").alias("rejected_id")).distinct()
    return docs.join(rejected, docs["doc_id"].cast("bigint") == rejected["rejected_id"], "left_anti")


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "n_toxic")
