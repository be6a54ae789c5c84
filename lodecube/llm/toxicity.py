"""Toxicity by the nearest labelled examples: exact TF-IDF cosine over a block-max inverted index, calibrated votes.

Fitting looks at a bounded sample of labelled rows (``max_examples``, by hash of the id) and keeps every word of theirs.
A word's weight is its inverse document frequency times how much it tells of the label (phi squared of word and label
among the examples, never quite 0), since in plain TF-IDF the prose around a slur outweighs it. Examples with equal
vectors are one entry that carries how many there are and how many are toxic. Scores are calibrated by cross-fitting:
examples of one quarter are judged by an index of the others, weights included, and a rising curve is fitted to what came
out. Scoring covers every row, whole texts, without limits.

The index keeps each term's postings in runs, one for each block of entries, with the largest weight of the run. A query
adds these maxima up to a bound for each block, reads blocks by falling bound and stops when the next bound can't reach
the k-th best cosine; entries that tie with the k-th are all kept, so the result is exact and doesn't depend on order.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shingles import LETTERS_ONLY, blocks, ranges, utf8, word_hashes
from .workspace import materialize, text_batches, tidy

BLOCK_ENTRIES = 64
FIRST_BLOCKS = 8  # read before the first look at the k-th cosine
ROOM = 1e-9  # cosines closer than this are ties
FOLDS = 4
Vector = tuple[np.ndarray, np.ndarray]  # numbers of terms or hashes of words, rising, and how often each stands


def held_out(doc_id: Column) -> Column:
    """Rows that no label is learnt from; a null id is held out from nothing."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def word_vectors(column: pa.Array) -> Iterator[Vector]:
    """Each text's distinct words as hashes, and their counts."""
    data, to = utf8(column)
    for a, b in blocks(to):
        words, at = word_hashes(data, to[a : b + 1], LETTERS_ONLY)
        for i in range(b - a):
            yield np.unique(words[at[i] : at[i + 1]], return_counts=True)


def term_vectors(column: pa.Array, vocabulary: np.ndarray) -> Iterator[Vector]:
    """Each text's terms (places in the sorted ``vocabulary``) and their counts; other words are left out."""
    data, to = utf8(column)
    size = max(1, len(vocabulary))
    for a, b in blocks(to):
        words, at = word_hashes(data, to[a : b + 1], LETTERS_ONLY)
        place = np.searchsorted(vocabulary, words)
        place[place == len(vocabulary)] = 0
        hit = np.flatnonzero(vocabulary[place] == words) if len(vocabulary) else np.empty(0, np.int64)
        text = np.searchsorted(at, hit, side="right") - 1
        pair, n = np.unique(text * size + place[hit], return_counts=True)
        cut = np.searchsorted(pair, np.arange(b - a + 1) * size)
        terms = pair % size
        for i in range(b - a):
            yield terms[cut[i] : cut[i + 1]], n[cut[i] : cut[i + 1]]


@dataclass
class BlockMaxIndex:
    """Unit vectors of the entries as postings by term, in runs by block."""

    size: np.ndarray  # examples that share an entry's vector
    positive: np.ndarray  # toxic ones of those
    example: np.ndarray  # the smallest doc_id among them
    term_at: np.ndarray  # a term's first run
    run_block: np.ndarray
    run_max: np.ndarray
    run_at: np.ndarray  # a run's first posting
    postings: np.ndarray  # by term, entries rising: an entry's number above, its weight as a 32-bit float below

    def _sum(self, postings: np.ndarray, share: np.ndarray) -> np.ndarray:
        return np.bincount(postings >> 32, share * postings.view("<f4")[::2], len(self.size))

    def nearest(self, terms: np.ndarray, weights: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Entries and cosines of the k nearest, by falling cosine; all that tie with the k-th. Cosines are above 0."""
        first, last = self.term_at[terms], self.term_at[terms + 1]
        run, share = ranges(first, last - first), np.repeat(weights, last - first)
        block = self.run_block[run]
        bound = np.bincount(block, share * self.run_max[run], -(-len(self.size) // BLOCK_ENTRIES))
        falling = np.sort(bound)[::-1]
        entries, cosines, floor, least, at = np.empty(0, np.int64), np.empty(0), 0.0, np.inf, 0
        while at < len(bound) and falling[at] > 0 and falling[at] >= floor - ROOM:
            most, at = least, len(bound) if at else FIRST_BLOCKS
            least = falling[at - 1] if at < len(bound) else max(floor - ROOM, 0.0)
            some = (bound >= least) & (bound < most) & (bound > 0)  # blocks of one bound are read together
            if 4 * some.sum() > len(bound):  # whole lists are read faster than most of their runs
                begin, end = self.run_at[first].tolist(), self.run_at[last].tolist()
                post = [slice(x, y) for x, y in zip(begin, end, strict=True)]
                score = self._sum(np.concatenate([self.postings[x] for x in post]), np.repeat(weights, np.subtract(end, begin)))
                entries, cosines, at = np.empty(0, np.int64), np.empty(0), len(bound)
            else:
                take = np.flatnonzero(some[block])
                begin = self.run_at[run[take]]
                length = self.run_at[run[take] + 1] - begin
                post = ranges(begin, length)
                score = self._sum(self.postings[post], np.repeat(share[take], length))
            found = np.flatnonzero(score > max(0.0, floor - ROOM))
            entries, cosines = np.concatenate((entries, found)), np.concatenate((cosines, score[found]))
            if len(cosines) > k:
                floor = np.partition(cosines, -k)[-k]
                keep = cosines >= floor - ROOM
                entries, cosines = entries[keep], cosines[keep]
        by = np.lexsort((entries, -cosines))
        return entries[by], cosines[by]


def build_index(vectors: list[Vector], toxic: np.ndarray, ids: np.ndarray, weight: np.ndarray) -> BlockMaxIndex:
    """``vectors``: an example's terms and counts. Examples without terms are no entries.

    Entries stand in the order of their heaviest terms, so that those of a block are alike and its bounds tight.
    """
    groups: dict[tuple[bytes, bytes], list[int]] = {}
    for i, (terms, counts) in enumerate(vectors):
        if len(terms):
            groups.setdefault((terms.tobytes(), counts.tobytes()), []).append(i)
    units = [(g, vectors[g[0]][0], unit(*vectors[g[0]], weight)) for g in groups.values()]
    units.sort(key=lambda u: (u[1][np.argsort(-u[2], kind="stable")[:3]].tolist(), int(ids[u[0]].min())))
    entry = np.repeat(np.arange(len(units)), [len(t) for _, t, _ in units])
    term = np.concatenate([t for _, t, _ in units]) if units else np.empty(0, np.int64)
    w = np.concatenate([u for _, _, u in units]) if units else np.empty(0)
    order = np.argsort(term, kind="stable")  # entries rise within a term
    w = w[order].astype("<f4")
    postings = (entry[order] << 32) | w.view("<u4")
    term, block = term[order], entry[order] // BLOCK_ENTRIES
    start = np.flatnonzero(np.concatenate(([True], (term[1:] != term[:-1]) | (block[1:] != block[:-1])))) if len(term) else np.empty(0, np.int64)
    return BlockMaxIndex(
        np.array([len(g) for g, _, _ in units], float),
        np.array([toxic[g].sum() for g, _, _ in units], float),
        np.array([ids[g].min() for g, _, _ in units], np.int64),
        np.searchsorted(term[start], np.arange(len(weight) + 1)),
        block[start],
        np.maximum.reduceat(w, start).astype(float) if len(start) else np.empty(0),
        np.append(start, len(term)),
        postings,
    )


def unit(terms: np.ndarray, counts: np.ndarray, weight: np.ndarray) -> np.ndarray:
    w = (1 + np.log(counts)) * weight[terms]
    return w / max(np.sqrt((w * w).sum()), 1e-300)


def term_weights(n: np.ndarray, p: np.ndarray, rows: int, toxic: int) -> np.ndarray:
    """Of words in ``n`` examples, ``p`` of them toxic: inverse document frequency times phi squared, a thousandth at least."""
    a, b = p.astype(float), (n - p).astype(float)
    c, d = toxic - a, rows - toxic - b
    phi2 = (a * d - b * c) ** 2 / np.maximum((a + b) * (c + d) * (a + c) * (b + d), 1e-9)
    return (np.log((1 + rows) / (1 + n)) + 1) * np.maximum(phi2, 1e-3 / max(1, rows))


@dataclass
class ToxicityModel:
    """A fitted model; small enough to go to every task, whatever the corpus."""

    vocabulary: np.ndarray
    weight: np.ndarray
    index: BlockMaxIndex
    prior: float
    k: int
    knots: tuple[np.ndarray, np.ndarray] = (np.array([0.0, 1.0]), np.array([0.0, 1.0]))
    known: dict = field(default_factory=dict, repr=False)

    def vote(self, terms: np.ndarray, counts: np.ndarray) -> tuple[float, list[tuple[int, float]]]:
        """Share of toxic examples among the neighbours, weighted by closeness, and the three nearest entries."""
        if not len(terms) or not len(self.index.size):
            return self.prior, []
        entries, cosines = self.index.nearest(terms, unit(terms, counts, self.weight), self.k)
        closeness = 1 / (1.05 - np.minimum(cosines, 1))  # a copy counts about twenty times as much as a stranger
        few = closeness.sum() < 1
        share = (closeness @ self.index.positive[entries] + self.prior) / (closeness @ self.index.size[entries] + 1) if not few else self.prior
        return float(share), list(zip(entries[:3].tolist(), cosines[:3].tolist(), strict=True))

    def score(self, terms: np.ndarray, counts: np.ndarray) -> tuple[float, list[tuple[int, float]]]:
        key = (terms.tobytes(), counts.tobytes())
        if key not in self.known:
            if len(self.known) > 2_000:
                self.known.clear()
            raw, near = self.vote(terms, counts)
            self.known[key] = float(np.interp(raw, *self.knots)), near
        return self.known[key]


def _isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the best rising fit of y over x, with smoothed ends."""
    pools: list[list[float]] = []  # sum of x, sum of y, how many
    for i in np.argsort(x, kind="stable"):
        pools.append([x[i], y[i], 1])
        while len(pools) > 1 and pools[-2][1] / pools[-2][2] >= pools[-1][1] / pools[-1][2]:
            last = pools.pop()
            pools[-1] = [a + b for a, b in zip(pools[-1], last, strict=True)]
    xs, ys = np.array([p[0] / p[2] for p in pools]), np.array([(p[1] + 0.5) / (p[2] + 1) for p in pools])
    return np.concatenate(([0.0], xs, [1.0])), np.concatenate((ys[:1] * 0.999, ys, ys[-1:] + (1 - ys[-1:]) * 0.001))


def model_of(words: list[Vector], toxic: np.ndarray, ids: np.ndarray, k: int) -> ToxicityModel:
    """A model without calibration of examples given by their words' hashes and counts."""
    flat = np.concatenate([h for h, _ in words]) if words else np.empty(0, np.uint64)
    vocabulary, place, n = np.unique(flat, return_inverse=True, return_counts=True)
    at = np.concatenate(([0], np.cumsum([len(h) for h, _ in words]))).astype(np.int64)
    marks = np.repeat(toxic, np.diff(at))
    weight = term_weights(n, np.bincount(place, marks, len(vocabulary)), len(words), int(toxic.sum()))
    vectors = [(place[at[i] : at[i + 1]], c) for i, (_, c) in enumerate(words)]
    return ToxicityModel(vocabulary, weight, build_index(vectors, toxic, ids, weight), float(toxic.mean()) if len(toxic) else 0.5, k)


def _terms_of(model: ToxicityModel, words: np.ndarray, counts: np.ndarray) -> Vector:
    place = np.minimum(np.searchsorted(model.vocabulary, words), max(0, len(model.vocabulary) - 1))
    hit = model.vocabulary[place] == words if len(model.vocabulary) else np.zeros(len(words), bool)
    return place[hit], counts[hit]


def fit_toxicity(docs: DataFrame, labels: DataFrame, *, max_examples: int = 5_000, k: int = 25) -> ToxicityModel:
    """Learn from ``labels(doc_id, toxic)`` outside the held-out rows; of several labels of a document the largest counts.

    Null ids, null labels and labels of absent documents teach nothing. Rows that repeat a doc_id are examples each.
    Without examples every score is 0.5. At most ``max_examples`` ids are taken; their distinct words reach the driver.
    """
    text_batches(docs.sparkSession)
    known = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).dropna().filter(~held_out(F.col("doc_id")))
    chosen = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_examples)
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(h.tobytes(), n.astype("<u4").tobytes()) for h, n in word_vectors(batch.column("text"))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic"), *(pa.array([f[i] for f in found], pa.binary()) for i in (0, 1))], names=["doc_id", "toxic", "words", "counts"])

    counted = sample.select(F.col("doc_id").cast("long").alias("doc_id"), "toxic", "text").mapInArrow(tidy("toxicity", count), "doc_id long, toxic int, words binary, counts binary")
    rows = sorted(materialize(counted, "examples").collect(), key=lambda r: (r["doc_id"], r["words"], r["counts"]))
    words = [(np.frombuffer(r["words"], "<u8").astype(np.uint64), np.frombuffer(r["counts"], "<u4").astype(np.int64)) for r in rows]
    toxic, ids = np.array([int(r["toxic"] > 0) for r in rows], float), np.array([r["doc_id"] for r in rows], np.int64)
    del rows
    model = model_of(words, toxic, ids, k)
    if not len(toxic):
        model.knots = np.array([0.0, 1.0]), np.array([0.5, 0.5])
        return model
    # copies of one text fall into one fold, by their words
    fold = np.array([crc32(h.tobytes()) % FOLDS for h, _ in words])
    test, rest = np.flatnonzero(fold == 0), np.flatnonzero(fold != 0)
    if len(test) and len(rest):
        other = model_of([words[i] for i in rest], toxic[rest], ids[rest], k)
        model.knots = _isotonic(np.array([other.vote(*_terms_of(other, *words[i]))[0] for i in test]), toxic[test])
    return model


def score_toxicity(docs: DataFrame, model: ToxicityModel, *, threshold: float = 0.3) -> DataFrame:
    """``docs`` with toxicity_score, toxicity_predicted and toxicity_evidence.

    Evidence is up to three nearest examples, each as ``doc_id cosine toxic/examples`` (of those that share its words).
    Every column and row stays; null and empty texts, and those without a word of any example, get the score of the
    share of toxic examples. Columns of those names are replaced.
    """
    text_batches(docs.sparkSession)
    made = ("toxicity_score", "toxicity_predicted", "toxicity_evidence")
    docs = docs.drop(*made)
    names = docs.columns
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m: ToxicityModel = sent.value
        for batch in batches:
            found = [m.score(*v) for v in term_vectors(batch.column("text"), m.vocabulary)]
            evidence = [[f"{m.index.example[e]} {c:.3f} {int(m.index.positive[e])}/{int(m.index.size[e])}" for e, c in near] for _, near in found]
            score = np.array([f[0] for f in found], float)
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(score), pa.array((score >= threshold).astype(np.int32)), pa.array(evidence, pa.list_(pa.string()))],
                names=[*names, *made],
            )

    schema = T.StructType([*docs.schema.fields, *(T.StructField(c, k) for c, k in zip(made, (T.DoubleType(), T.IntegerType(), T.ArrayType(T.StringType())), strict=True))])
    return docs.mapInArrow(tidy("toxicity", run), schema)
