"""Benchmark decontamination: latent semantic retrieval, then longest-common-subsequence and answer checks.

Passages are windows of ``window`` words over whole texts. Their TF-IDF vectors use the benchmark's own words, with
document frequencies counted over all passages of the corpus; words in more than ``max_share`` of them are left out of
the vectors. A randomised SVD finds the leading right singular subspace: tasks multiply their passages
with a thin random matrix and back; the partial products are added up by blocks of terms, in two levels, and the sum
(terms x rank numbers) is all that reaches the driver. Items and overlapping passages are compared by cosine in that subspace. Items that keep too few words there, as
those do that are copied all over the corpus, have a second, exact way to candidates: all passages in whose surroundings
enough of an item's words stand, common or not. Candidates are then decided on whole words: the longest common subsequence of item and passage surroundings, and whether the item's answer is there too.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shingles import LETTERS_ONLY, blocks, ranges, utf8, word_hashes
from .workspace import text_batches, tidy

BLOCK_TERMS = 64  # terms whose rows of a partial product travel together
GROUPS = 16  # of tasks whose partial products are added up first


def lcs_length(words: list, masks: dict, length: int) -> int:
    """Longest common subsequence by bit-parallel dynamic programming; ``masks``: where each word stands in the item."""
    full = (1 << length) - 1
    row = full
    for w in words:
        m = masks.get(w)
        if m:
            u = row & m
            row = ((row + u) | (row - u)) & full
    return length - row.bit_count()


def _masks(words: list) -> dict:
    out: dict = {}
    for i, w in enumerate(words):
        out[w] = out.get(w, 0) | 1 << i
    return out


class WordCover:
    """Passages whose surroundings hold at least ``min_lcs`` of an item's words: no longer subsequence is possible elsewhere.

    An item is a run of 64-bit numbers with a bit for each of its words. The bits of the words in a stride of text are
    put together, then those of the strides that a passage and an item's length on both sides touch.
    """

    def __init__(self, items: list[list[int]], numbers: list[int], vocabulary: np.ndarray, min_lcs: float):
        self.vocabulary, self.items = vocabulary, []
        for i in numbers:
            place, k = np.searchsorted(vocabulary, np.array(items[i], np.uint64)), np.arange(len(items[i]))
            limbs = np.zeros((-(-len(k) // 64), len(vocabulary)), np.uint64)
            np.bitwise_or.at(limbs, (k // 64, place), np.uint64(1) << (k % 64).astype(np.uint64))
            self.items.append((i, len(k), min_lcs * len(k), limbs))

    def passages(self, words: np.ndarray, at: np.ndarray, window: int, stride: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(item, texts, numbers of the passages in them)."""
        if not self.items or not len(words):
            return
        place = np.searchsorted(self.vocabulary, words)
        place[place == len(self.vocabulary)] = 0
        hit = np.flatnonzero(self.vocabulary[place] == words)
        if not len(hit):
            return
        term, pad = place[hit], -(-max(n for _, n, _, _ in self.items) // stride)
        cells = -(-np.diff(at) // stride)
        first = np.concatenate(([0], np.cumsum(cells + pad)))[:-1] + pad  # empty strides part the texts
        text = np.searchsorted(at, hit, side="right") - 1
        cell = first[text] + (hit - at[text]) // stride
        start = np.flatnonzero(np.concatenate(([True], cell[1:] != cell[:-1])))
        filled, total = cell[start], int((cells + pad).sum()) + 2 * pad + window // stride
        for i, size, need, limbs in self.items:
            reach = -(-size // stride)
            span, covered = 2 * reach + window // stride, np.zeros(total, np.int64)
            for limb in limbs:
                bits = np.zeros(total, np.uint64)
                bits[filled] = np.bitwise_or.reduceat(limb[term], start)
                done = 1
                while done < span:
                    step = min(done, span - done)
                    bits[:-step] |= bits[step:]
                    done += step
                covered += np.bitwise_count(bits)
            found = np.flatnonzero(covered >= need) + reach
            where = np.searchsorted(first, found, side="right") - 1
            number = found - first[where]
            inside = (where >= 0) & (number < cells[where])
            if inside.any():
                yield i, where[inside], number[inside]


@dataclass
class Benchmark:
    """The items, small enough for every task: ``max_items`` bounds them."""

    ids: list[int]
    words: list[list[int]]
    answers: list[list[int]]
    vocabulary: np.ndarray


def read_benchmark(items: DataFrame, max_items: int, answer: str | None = None) -> Benchmark:
    """Items with text; without an answer column the last fifth of an item's words (three at least) is its answer."""
    rows = items.select("item_id", "text", *([F.col(answer).alias("answer")] if answer else [])).dropna(subset=["item_id", "text"]).limit(max_items + 1).collect()
    if len(rows) > max_items:
        raise ValueError(f"more than max_items = {max_items} benchmark items; pass them in parts")
    rows = sorted(rows, key=lambda r: (r["item_id"], r["text"]))
    h, at = word_hashes(*utf8(pa.array([r["text"] for r in rows], pa.string())), LETTERS_ONLY)
    words = [h[at[i] : at[i + 1]].tolist() for i in range(len(rows))]
    if answer:
        g, to = word_hashes(*utf8(pa.array([r["answer"] for r in rows], pa.string())), LETTERS_ONLY)
        answers = [g[to[i] : to[i + 1]].tolist() for i in range(len(rows))]
    else:
        answers = [w[-max(3, len(w) // 5) :] for w in words]
    keep = [i for i, w in enumerate(words) if w]
    return Benchmark([rows[i]["item_id"] for i in keep], [words[i] for i in keep], [answers[i] for i in keep], np.unique(h))


def _passages(words: np.ndarray, at: np.ndarray, vocabulary: np.ndarray, window: int, stride: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(passage, term, count) of all passages with vocabulary words; a passage is ``text << 32 | number``.

    Passage k of a text starts at word k * stride; the last may be shorter.
    """
    if not len(vocabulary) or not len(words):
        return (np.empty(0, np.int64),) * 3
    place = np.searchsorted(vocabulary, words)
    place[place == len(vocabulary)] = 0
    hit = np.flatnonzero(vocabulary[place] == words)
    text = np.searchsorted(at, hit, side="right") - 1
    term, number = place[hit], (hit - at[text]) // stride
    parts = []
    for back in range(window // stride):
        ok = number >= back
        parts.append((((text << 32) | (number - back)) * len(vocabulary) + term)[ok] if not ok.all() else ((text << 32) | (number - back)) * len(vocabulary) + term)
    key, n = np.unique(np.concatenate(parts), return_counts=True)
    return key // len(vocabulary), key % len(vocabulary), n


def _rows(passage: np.ndarray, term: np.ndarray, n: np.ndarray, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts of rows, each entry's row, unit weights."""
    start = np.flatnonzero(np.concatenate(([True], passage[1:] != passage[:-1])))
    w = ((1 + np.log(n)) * idf[term]).astype(np.float32)
    row = np.repeat(np.arange(len(start)), np.diff(np.concatenate((start, [len(passage)]))))
    norm = np.sqrt(np.add.reduceat(w * w, start))
    return start, row, w / norm[row]


def _sparse_times(out: np.ndarray, n_out: int, at: np.ndarray, w: np.ndarray, thin: np.ndarray) -> np.ndarray:
    """Row o of the result is the sum of ``w * thin[at]`` over entries with ``out`` = o, which rise.

    Entries of 64 rows at a time become one small dense product, which is much faster than summing runs of long rows.
    """
    result = np.zeros((n_out, thin.shape[1]), np.float32)
    cuts = np.searchsorted(out, np.arange(0, n_out + 64, 64))
    for k in np.flatnonzero(cuts[1:] > cuts[:-1]):
        rows = result[64 * k : 64 * k + 64]
        for a in range(cuts[k], cuts[k + 1], 4096):
            b = min(a + 4096, cuts[k + 1])
            pick = np.zeros((len(rows), b - a), np.float32)
            pick[out[a:b] - 64 * k, np.arange(b - a)] = w[a:b]
            rows += pick @ thin[at[a:b]]
    return result


def _each_block(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """The first row of each block of texts, the words of its texts, and where each text's begin."""
    data, to = utf8(batch.column("text"))
    for a, b in blocks(to):
        words, at = word_hashes(data, to[a : b + 1], LETTERS_ONLY)
        yield a, words, at


def passage_frequencies(docs: DataFrame, vocabulary: np.ndarray, window: int) -> tuple[np.ndarray, int]:
    """In how many passages of the corpus each term stands, and how many passages there are."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df, total = np.zeros(len(vocabulary) + 1, np.int64), 0
        for _, words, at in (x for batch in batches for x in _each_block(batch)):
            _, term, _ = _passages(words, at, vocabulary, window, window)
            df[:-1] += np.bincount(term, minlength=len(vocabulary))
            total += int((-(-np.diff(at) // window)).sum())
        df[-1] = total
        some = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(df[some])], names=["term", "n"])

    found = docs.mapInArrow(tidy("decontamination", run), "term long, n long").groupBy("term").agg(F.sum("n").alias("n")).collect()  # the vocabulary at most
    df = np.zeros(len(vocabulary) + 1, np.int64)
    for r in found:
        df[r["term"]] = r["n"]
    return df[:-1], int(df[-1])


def _gram_times(docs: DataFrame, vocabulary: np.ndarray, idf: np.ndarray, window: int, thin: np.ndarray) -> np.ndarray:
    """(A'A) times a thin matrix, A being all passages' unit TF-IDF rows; A is never stored."""
    shape = thin.shape
    sent = docs.sparkSession.sparkContext.broadcast((vocabulary, idf, thin.astype(np.float32)))

    def multiply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary, idf, thin = sent.value
        total = np.zeros(shape, np.float32)
        for _, words, at in (x for batch in batches for x in _each_block(batch)):
            passage, term, n = _passages(words, at, vocabulary, window, window)
            if len(term):
                start, row, w = _rows(passage, term, n, idf)
                image = _sparse_times(row, len(start), term, w, thin)
                order = np.argsort(term, kind="stable")
                total += _sparse_times(term[order], len(vocabulary), row[order], w[order], image)
        some = [k for k in range(0, shape[0], BLOCK_TERMS) if total[k : k + BLOCK_TERMS].any()]
        yield from _parts({k // BLOCK_TERMS: total[k : k + BLOCK_TERMS] for k in some})

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for block, part in zip(batch.column("block").to_pylist(), batch.column("part"), strict=True):
                numbers = np.frombuffer(part.as_buffer(), np.float32)
                sums[block] = sums[block] + numbers if block in sums else numbers.astype(float)
        yield from _parts(sums)

    schema = "block int, part binary"
    parts = docs.mapInArrow(tidy("decontamination", multiply), schema).withColumn("some", F.pmod(F.spark_partition_id(), F.lit(GROUPS)))
    level = parts.repartition("block", "some").select("block", "part").mapInArrow(tidy("decontamination", add), schema)
    total = np.zeros(shape)
    for r in level.repartition("block").mapInArrow(tidy("decontamination", add), schema).collect():  # terms x rank numbers
        rows = total[r["block"] * BLOCK_TERMS : (r["block"] + 1) * BLOCK_TERMS]
        rows += np.frombuffer(r["part"], np.float32).reshape(rows.shape)
    return total


def _parts(sums: dict[int, np.ndarray]) -> Iterator[pa.RecordBatch]:
    """Blocks of rows as (block, part), a few in a batch."""
    keys = sorted(sums)
    for i in range(0, len(keys), 64):
        some = keys[i : i + 64]
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array([sums[k].astype(np.float32).tobytes() for k in some], pa.binary())], names=["block", "part"])


def randomised_svd(docs: DataFrame, vocabulary: np.ndarray, idf: np.ndarray, *, window: int, rank: int, rounds: int = 1, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """Leading right singular vectors (terms x rank) and singular values of the passages' TF-IDF matrix.

    Every round multiplies the current basis by A'A in one pass over the corpus. The last pass also gives the small
    Rayleigh-Ritz problem whose solution turns the basis into singular vectors.
    """
    rank = min(rank, len(vocabulary))
    basis = np.linalg.qr(np.random.default_rng(seed).standard_normal((len(vocabulary), rank)))[0]
    for _ in range(rounds - 1):
        basis = np.linalg.qr(_gram_times(docs, vocabulary, idf, window, basis))[0]
    image = _gram_times(docs, vocabulary, idf, window, basis)
    # Nystroem form: A'A is approximated by image (basis' image)^-1 image', whose eigenvectors lie in the image's span
    core = basis.T @ image
    values, vectors = np.linalg.eigh((core + core.T) / 2)
    keep = values > max(values.max(initial=0), 1e-12) * 1e-10
    left, size, _ = np.linalg.svd(image @ (vectors[:, keep] / np.sqrt(values[keep])), full_matrices=False)
    return left, size


def find_leaks(
    docs: DataFrame,
    items: DataFrame,
    *,
    window: int = 48,
    rank: int = 256,
    min_cosine: float = 0.4,
    min_lcs: float = 0.6,
    sure_lcs: float = 0.8,
    max_share: float = 0.01,
    max_items: int = 5_000,
    answer: str | None = None,
) -> DataFrame:
    """Pairs of ``docs(doc_id, text)`` and ``items(item_id, text)`` that are candidates and share ``min_lcs`` of an item's words.

    A candidate's cosine is at least ``min_cosine``, times the square root of the item's share of a window where items
    are shorter: what stands around a short item lowers its cosine by about that much. Words in over ``max_share`` of
    passages are not in the vectors. An item is left to the cosine only if it keeps so many other words that a text which
    lacks as many of them as ``min_lcs`` allows still reaches ``min_cosine``; for all others every passage with enough of
    the item's words around it is a candidate, and its cosine, 0 without vectors, decides nothing.

    Returns doc_id, item_id, cosine, lcs (share of the item's words in the longest common subsequence), answer_found,
    contaminated: lcs of at least ``sure_lcs``, or of ``min_lcs`` with the answer found. Null or empty texts match
    nothing. Repeated rows give repeated pairs.
    """
    schema = "doc_id long, item_id long, cosine double, lcs double, answer_found boolean, contaminated boolean"
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    search = _prepared(docs, items, window, rank, min_cosine, min_lcs, sure_lcs, max_share, max_items, answer)
    if search is None:
        return docs.sparkSession.createDataFrame([], schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = search()
        for batch in batches:
            cols = list(zip(*find(batch), strict=True)) or [()] * 6
            kinds = (pa.int64(), pa.float64(), pa.float64(), pa.bool_(), pa.bool_())
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").take(pa.array(cols[0], pa.int64())), *(pa.array(c, k) for c, k in zip(cols[1:], kinds, strict=True))],
                names=["doc_id", "item_id", "cosine", "lcs", "answer_found", "contaminated"],
            )

    return docs.mapInArrow(tidy("decontamination", run), schema)


def _prepared(docs: DataFrame, items: DataFrame, window: int, rank: int, min_cosine: float, min_lcs: float, sure_lcs: float, max_share: float, max_items: int, answer: str | None) -> Callable | None:
    """What makes a task's search, from all of ``docs``; None if nothing can be found."""
    text_batches(docs.sparkSession)
    bench = read_benchmark(items, max_items, answer)
    df, total = passage_frequencies(docs, bench.vocabulary, window) if len(bench.vocabulary) else (np.zeros(0), 0)
    telling = (df > 0) & (df <= max(max_share * total, 20))
    vocabulary, idf = bench.vocabulary[telling], np.log((1 + total) / (1 + df[telling])) + 1
    if not (df > 0).any():
        return None
    basis = randomised_svd(docs, vocabulary, idf, window=window, rank=rank)[0] if len(vocabulary) else np.zeros((0, 1))
    kept = [int(np.isin(np.array(w, np.uint64), vocabulary).sum()) for w in bench.words]
    weak = [i for i, w in enumerate(bench.words) if kept[i] * (1 - min_cosine**2) < (1 - min_lcs) * len(w)]
    cover = WordCover(bench.words, weak, bench.vocabulary, min_lcs)
    index = np.zeros((len(bench.ids), basis.shape[1]), np.float32)
    for i, words in enumerate(bench.words):
        passage, term, n = _passages(np.array(words, np.uint64), np.array([0, len(words)]), vocabulary, len(words), len(words))
        if len(term):
            _, _, w = _rows(passage, term, n, idf)
            index[i] = w @ basis[term]
    norm = np.linalg.norm(index, axis=1, keepdims=True)
    index /= np.maximum(norm, 1e-9)
    floor = min_cosine * np.sqrt(np.minimum(1, np.array([len(w) for w in bench.words]) / window)).astype(np.float32)
    sent = docs.sparkSession.sparkContext.broadcast((bench, vocabulary, idf, basis.astype(np.float32), index, floor, cover))
    return _search(sent, window, min_lcs, sure_lcs)


def _search(sent, window: int, min_lcs: float, sure_lcs: float) -> Callable:
    """Makes, in a task, the function from a batch of texts to (row, item_id, cosine, lcs, answer_found, contaminated)."""

    def prepare() -> Callable[[pa.RecordBatch], list[tuple]]:
        bench, vocabulary, idf, basis, index, floor, cover = sent.value
        masks = [_masks(w) for w in bench.words]
        answers = [_masks(w) for w in bench.answers]
        stride = window // 2
        sets = [set(w) for w in bench.words]
        spare = np.array([len(w) - len(x) for w, x in zip(bench.words, sets, strict=True)])
        size, longest, many = np.array([len(w) for w in bench.words]), max(map(len, bench.words)), len(bench.vocabulary)
        terms = np.full((len(sets), max(map(len, sets))), many)  # an item's words; the rest is a word that no text has
        for i, x in enumerate(sets):
            terms[i, : len(x)] = np.searchsorted(bench.vocabulary, np.array(sorted(x), np.uint64))

        def enough_words(text: np.ndarray, number: np.ndarray, item: np.ndarray, words: np.ndarray, at: np.ndarray) -> np.ndarray:
            """Which candidates, passages by text and number, have so many of an item's words around that a subsequence can be long enough."""
            key, row = np.unique((text << 32) | number, return_inverse=True)
            first = at[key >> 32] + (key & 0xFFFFFFFF) * stride
            place = np.minimum(np.searchsorted(bench.vocabulary, words), many - 1)
            known = np.flatnonzero(bench.vocabulary[place] == words)
            known_terms = place[known]
            lo = np.searchsorted(known, np.maximum(at[key >> 32], first - longest))
            length = np.searchsorted(known, np.minimum(at[(key >> 32) + 1], first + window + longest)) - lo
            order, count, rows = np.argsort(row, kind="stable"), np.zeros(len(row), np.int64), max(64, (1 << 24) // (many + 1))
            cut = np.searchsorted(row[order], np.arange(0, len(key) + rows, rows))
            for k, begin in enumerate(range(0, len(key), rows)):
                here = slice(begin, begin + rows)
                present = np.zeros((len(key[here]), many + 1), bool)
                present[np.repeat(np.arange(len(present)), length[here]), known_terms[ranges(lo[here], length[here])]] = True
                for c in range(cut[k], cut[k + 1], 65_536):
                    some = order[c : min(c + 65_536, cut[k + 1])]
                    count[some] = present[(row[some] - begin)[:, None], terms[item[some]]].sum(axis=1)
            return count + spare[item] >= min_lcs * size[item] - 1e-9

        def find_block(words: np.ndarray, at: np.ndarray) -> dict[tuple[int, int], tuple]:
            passage, term, n = _passages(words, at, vocabulary, window, stride)
            latent, heads = np.zeros((0, index.shape[1]), np.float32), np.zeros(0, np.int64)
            keys, items, cosines = [], [], []
            if len(term):
                start, row, w = _rows(passage, term, n, idf)
                heads = passage[start]
                latent = _sparse_times(row, len(start), term, w, basis)
                latent /= np.maximum(np.linalg.norm(latent, axis=1, keepdims=True), 1e-9)
                for lo in range(0, len(latent), 4096):
                    cosine = latent[lo : lo + 4096] @ index.T
                    r, i = np.nonzero(cosine >= floor)
                    keys, items, cosines = [*keys, heads[lo + r]], [*items, i], [*cosines, cosine[r, i]]
            for i, texts, numbers in cover.passages(words, at, window, stride):
                key = (texts << 32) | numbers
                r = np.searchsorted(heads, key)
                has = np.flatnonzero(r < len(heads))
                has = has[heads[r[has]] == key[has]]
                near = np.zeros(len(key))
                near[has] = latent[r[has]] @ index[i]
                keys, items, cosines = [*keys, key], [*items, np.full(len(key), i)], [*cosines, near]
            best: dict[tuple[int, int], tuple] = {}
            if not keys:
                return best
            key, item, cosine = np.concatenate(keys), np.concatenate(items), np.concatenate(cosines)
            text, number = key >> 32, key & 0xFFFFFFFF
            some = np.flatnonzero(enough_words(text, number, item, words, at))
            text, item, cosine, first = text[some], item[some], cosine[some], at[text[some]] + number[some] * stride
            a, b = np.maximum(at[text], first - size[item]), np.minimum(at[text + 1], first + window + size[item])
            for t, i, c, lo, hi in zip(text.tolist(), item.tolist(), cosine.tolist(), a.tolist(), b.tolist(), strict=True):
                old = best.get((t, i))
                if old and old[1] >= 1:
                    continue
                near = words[lo:hi].tolist()
                lcs = lcs_length(near, masks[i], len(bench.words[i])) / len(bench.words[i])
                if lcs >= min_lcs and (old is None or lcs > old[1]):
                    answered = lcs_length(near, answers[i], len(bench.answers[i])) >= 0.6 * len(bench.answers[i])
                    best[t, i] = (c, lcs, answered, lcs >= sure_lcs or answered)
            return best

        def find(batch: pa.RecordBatch) -> list[tuple]:
            out = []
            for row, words, at in _each_block(batch):
                out += [(row + text, bench.ids[i], *found) for (text, i), found in find_block(words, at).items()]
            return out

        return find

    return prepare


def drop_contaminated(docs: DataFrame, items: DataFrame, *, window: int = 48, rank: int = 256, min_cosine: float = 0.4, min_lcs: float = 0.6, sure_lcs: float = 0.8, max_share: float = 0.01, max_items: int = 5_000, answer: str | None = None) -> DataFrame:
    """``docs`` without the rows whose text holds a benchmark item, by the rules of ``find_leaks``; all columns stay.

    Every row is judged by its own text, whatever its doc_id: a null one, or one that other rows have too.
    """
    search = _prepared(docs.select(F.lit(0).alias("doc_id"), "text"), items, window, rank, min_cosine, min_lcs, sure_lcs, max_share, max_items, answer)
    if search is None:
        return docs

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = search()
        for batch in batches:
            clean = np.ones(batch.num_rows, bool)
            clean[[r[0] for r in find(batch) if r[5]]] = False
            yield batch.filter(pa.array(clean))

    return docs.mapInArrow(tidy("decontamination", run), docs.schema)
