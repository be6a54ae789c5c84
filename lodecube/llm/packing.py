"""Packing token sequences: large items are matched in pairs, small ones fill the gaps by best fit.

The plan depends only on how many pieces there are of each length, so the driver sees at most ``capacity`` x ``SALTS``
counts whatever the corpus, and works on runs of equal bins instead of single bins. Pieces longer than a third of the
capacity meet at most twice in a bin (three would overflow it); the longest takes the longest partner that fits.
Shorter pieces then go, in falling length, to the tightest gap. Executors look their piece's place up by
(length, rank); ranks come from salted windows, so that a length that many pieces share is dealt to many tasks.
"""

from __future__ import annotations

import re
import zlib
from array import array
from collections import defaultdict
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .workspace import keeping, materialize, text_batches, tidy

SALTS = 32
WORDS_KEPT = 600_000  # words of a generation whose ids a worker remembers
LATIN = "\u0100"  # letters below are single, composed code points whose lower case is alike everywhere
JOINED_MARKS = re.compile(r"[^\w\s][.,](?:\s|$)|_[.,]")

_encoders: dict[str, Callable[[list[str]], list[bytes]]] = {}


def default_tokenizer() -> str:
    from lodecube import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class _Recent(dict):
    """A dict of what was used lately: two generations, of which the older one goes when the newer is full."""

    def __init__(self, most: int):
        super().__init__()
        self.most, self.older = most, {}

    def turn(self) -> None:
        if len(self) > self.most:
            self.older = dict(self)
            self.clear()

    def revive(self, key: str) -> bool:
        value = self.older.pop(key, None)
        if value is not None:
            self[key] = value
        return value is not None


def encoder(path: str) -> Callable[[list[str]], list[bytes]]:
    """Texts to their ids as little-endian 32-bit numbers.

    The vocabulary's pieces never cross white space and its normaliser works inside words, so a text's ids are its
    words' ids in order. Full stops and commas that close a word are words of their own, unless another mark stands
    before one (the splitter keeps marks in a row together). A worker remembers the words that it has met lately.
    """
    if path not in _encoders:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer, pre_tokenizers

        whole, stem_only = Tokenizer.from_file(path), Tokenizer.from_file(path)
        stem_only.normalizer = None  # stems are lower-case letters below U+0100: nothing to normalise or split
        stem_only.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        vocabulary = whole.get_vocab()
        ends = np.zeros(max(vocabulary.values()) + 1, bool)  # ids that close a word: a stem's last, and only that
        ends[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        words = _Recent(WORDS_KEPT)

        def stem_ids(texts: list[str]) -> Iterator[tuple[str, bytes]]:
            for i in range(0, len(texts), 1024):
                part = texts[i : i + 1024]
                found = np.array(stem_only.encode_batch_fast([" ".join(part).lower()], add_special_tokens=False)[0].ids, "<u4")
                cut = [0, *((np.flatnonzero(ends[found]) + 1) * 4).tolist()]
                raw = found.tobytes()
                yield from zip(part, (raw[a:b] for a, b in zip(cut, cut[1:], strict=False)), strict=True)

        def other_ids(texts: list[str]) -> Iterator[tuple[str, bytes]]:
            for i in range(0, len(texts), 4096):
                part = texts[i : i + 4096]
                yield from zip(part, (array("I", e.ids).tobytes() for e in whole.encode_batch_fast(part, add_special_tokens=False)), strict=True)

        def resolve(new: set[str]) -> dict[str, bytes]:
            known = {w: words[w] for w in new if words.revive(w)}
            stems, other = [], []
            for w in new:
                if w not in known:
                    (stems if w.isalpha() and (w.isascii() or max(w) < LATIN) else other).append(w)
            known.update(stem_ids(stems))
            known.update(other_ids(other))
            return known

        def prepare(text: str) -> list[str]:
            if "<|" not in text and (text.isascii() or max(text) < LATIN) and not JOINED_MARKS.search(text):
                text = (text.lower() + " ").replace("\n", " ").replace(". ", " . ").replace(", ", " , ")
            else:
                text = text.replace("\n", " ")
            return text.split(" ")

        def encode(texts: list[str]) -> list[bytes]:
            words.turn()
            split = list(map(prepare, texts))
            found = [list(map(words.get, ws)) for ws in split]
            new = resolve({w for ws, f in zip(split, found, strict=True) for w, b in zip(ws, f, strict=True) if b is None})
            words.update(new)
            return [b"".join(f if None not in f else [new[w] if b is None else b for w, b in zip(ws, f, strict=True)]) for ws, f in zip(split, found, strict=True)]

        _encoders[path] = encode
        keeping("packing", _encoders.clear)
    return _encoders[path]


def token_pieces(docs: DataFrame, *, tokenizer: str, capacity: int = 4096, end_id: int = 1, with_ids: bool = False) -> DataFrame:
    """Pieces of ``docs(doc_id, text)``: doc_id, piece, start, length, ids_crc32 and, if asked for, ids.

    A document is its ids and then ``end_id``; a null text is empty, so it has one piece of length 1. Only documents
    longer than ``capacity`` are cut.
    """
    text_batches(docs.sparkSession)
    end = np.array([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer)
        for batch in batches:
            ids = batch.column("doc_id").to_pylist()
            for begin in range(0, len(ids), 512):
                out = defaultdict(list)
                encoded = encode([t or "" for t in batch.column("text").slice(begin, 512).to_pylist()])
                for doc_id, tokens in zip(ids[begin : begin + 512], encoded, strict=True):
                    whole = tokens + end
                    for piece, at in enumerate(range(0, len(whole), 4 * capacity)):
                        part = whole[at : at + 4 * capacity]
                        row = (doc_id, piece, at // 4, len(part) // 4, zlib.crc32(part))
                        for k, v in zip(("doc_id", "piece", "start", "length", "ids_crc32"), row, strict=True):
                            out[k].append(v)
                        if with_ids:
                            out["ids"].append(np.frombuffer(part, "<i4"))
                kinds = {"doc_id": pa.int64(), "piece": pa.int32(), "ids": pa.list_(pa.int32())}
                yield pa.RecordBatch.from_arrays([pa.array(v, kinds.get(k, pa.int64())) for k, v in out.items()], names=list(out))

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * with_ids
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(tidy("packing", run), schema)


class _Bins:
    """Open bins in runs of equal ones, by gap."""

    def __init__(self, counts: np.ndarray):
        self.capacity = len(counts) - 1
        self.left = counts.copy()
        self.next_rank = np.zeros(len(counts), np.int64)
        self.by_gap: dict[int, list[tuple[int, int]]] = defaultdict(list)  # gap: (first bin, how many)
        self.open = np.zeros(len(counts), bool)
        self.bins = 0
        self.runs: list[tuple[int, int, int, int, int]] = []  # length, first rank, first bin, pieces a bin, offset

    def put(self, length: int, first: int, bins: int, each: int, offset: int) -> None:
        self.runs.append((length, int(self.next_rank[length]), first, each, offset))
        self.next_rank[length] += bins * each
        self.left[length] -= bins * each

    def add(self, gap: int, first: int, bins: int) -> None:
        if bins:
            self.by_gap[gap].append((first, bins))
            self.open[gap] = True

    def fresh(self, bins: int) -> int:
        self.bins += bins
        return self.bins - bins

    def match_large(self) -> None:
        third = self.capacity // 3
        for length in range(self.capacity, third, -1):
            while n := int(self.left[length]):
                top = min(self.capacity - length, length)
                fitting = np.flatnonzero(self.left[third + 1 : top + 1]) if top > third else ()
                if not len(fitting):
                    first = self.fresh(n)
                    self.put(length, first, n, 1, 0)
                    self.add(self.capacity - length, first, n)
                    break
                other = third + 1 + int(fitting[-1])
                pairs = n // 2 if other == length else min(n, int(self.left[other]))
                if not pairs:  # one is left and only its own length would fit
                    smaller = fitting[:-1]
                    if not len(smaller):
                        first = self.fresh(1)
                        self.put(length, first, 1, 1, 0)
                        self.add(self.capacity - length, first, 1)
                        break
                    other, pairs = third + 1 + int(smaller[-1]), 1
                first = self.fresh(pairs)
                self.put(length, first, pairs, 1, 0)
                self.put(other, first, pairs, 1, length)
                self.add(self.capacity - length - other, first, pairs)

    def fill_gaps(self) -> None:
        for length in range(self.capacity // 3, 0, -1):
            while n := int(self.left[length]):
                gaps = np.flatnonzero(self.open[length:])
                if len(gaps):
                    gap = length + int(gaps[0])
                    first, bins = self.by_gap[gap].pop()
                    self.open[gap] = bool(self.by_gap[gap])
                else:
                    gap = self.capacity
                    bins = -(-n // (gap // length))
                    first = self.fresh(bins)
                offset, each = self.capacity - gap, gap // length
                full = min(bins, n // each)
                if full:
                    self.put(length, first, full, each, offset)
                    self.add(gap - each * length, first, full)
                rest = n - full * each
                if full < bins and rest:
                    self.put(length, first + full, 1, rest, offset)
                    self.add(gap - rest * length, first + full, 1)
                    full += 1
                self.add(gap, first + full, bins - full)


def packing_plan(counts: np.ndarray) -> tuple[np.ndarray, int]:
    """``counts[n]`` pieces of length n to runs (length, first rank, first bin, pieces a bin, offset), and the number of bins."""
    bins = _Bins(np.asarray(counts, np.int64))
    bins.match_large()
    bins.fill_gaps()
    runs = np.array(sorted(bins.runs), np.int64).reshape(-1, 5)
    return runs, bins.bins


def pack_pieces(pieces: DataFrame, capacity: int = 4096) -> DataFrame:
    """``pieces(doc_id, piece, length, ...)`` with ``sequence_id`` and ``offset``; all columns stay.

    ``pieces`` is read twice and should be a written table. Repeated rows are packed each; lengths above the capacity
    are refused.
    """
    salted = pieces.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(SALTS)).cast("int"))
    counted = salted.groupBy("length", "_salt").count().collect()  # at most capacity * SALTS rows
    table = np.zeros((capacity + 1, SALTS), np.int64)
    for r in counted:
        if not 0 < r["length"] <= capacity:
            raise ValueError(f"a piece of length {r['length']} in sequences of {capacity}")
        table[r["length"], r["_salt"]] = r["count"]
    base = np.cumsum(table, axis=1) - table
    runs, _ = packing_plan(table.sum(axis=1))
    key = (runs[:, 0] << 44) | runs[:, 1]
    names = pieces.columns

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            length, salt, n = (b.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("length", "_salt", "_n"))
            rank = base[length, salt] + n - 1
            run = runs[np.searchsorted(key, (length << 44) | rank, side="right") - 1]
            nth = rank - run[:, 1]
            yield pa.RecordBatch.from_arrays(
                [*(b.column(c) for c in names), pa.array(run[:, 2] + nth // run[:, 3]), pa.array(run[:, 4] + nth % run[:, 3] * length)],
                names=[*names, "sequence_id", "offset"],
            )

    ranked = salted.withColumn("_n", F.row_number().over(Window.partitionBy("length", "_salt").orderBy("doc_id", "piece")))
    schema = T.StructType([*pieces.schema.fields, T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())])
    return ranked.mapInArrow(tidy("packing", place), schema)


def sequences(packed: DataFrame) -> DataFrame:
    """Token ids of each sequence from packed pieces with ``ids``; a group holds at most ``capacity`` ids."""
    parts = F.sort_array(F.collect_list(F.struct("offset", "doc_id", "piece", "ids")))
    return packed.groupBy("sequence_id").agg(parts.alias("parts")).select(
        "sequence_id", F.flatten(F.transform("parts", lambda p: p["ids"])).alias("ids"), F.transform("parts", lambda p: p["doc_id"]).alias("doc_ids")
    )


def pack_documents(docs: DataFrame, *, tokenizer: str | None = None, capacity: int = 4096, end_id: int = 1) -> DataFrame:
    """All of ``docs(doc_id, text)`` cut, packed and placed: one row for each piece."""
    pieces = token_pieces(docs, tokenizer=tokenizer or default_tokenizer(), capacity=capacity, end_id=end_id)
    return pack_pieces(materialize(pieces, "pieces"), capacity)
