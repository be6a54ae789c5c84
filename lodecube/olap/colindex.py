"""Column-wise structures: dictionaries, value-to-record lists, and their compressed forms."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def build_dictionary(df: DataFrame, attrs: list[str]) -> DataFrame:
    """(attr, code, value, freq): codes from 0 in the order of values, numbered within each attribute."""
    pairs = df.select(F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs])).alias("p"))
    counted = pairs.filter("p.value is not null").groupBy("p.attr", "p.value").agg(F.count("*").alias("freq"))
    code = F.row_number().over(Window.partitionBy("attr").orderBy("value")) - 1
    return counted.select("attr", code.cast("int").alias("code"), "value", "freq")


def encode(df: DataFrame, dictionary: DataFrame, attrs: list[str]) -> DataFrame:
    """``df`` with codes instead of the values of ``attrs``; nulls and unknown values are null."""
    for a in attrs:
        d = dictionary.filter(F.col("attr") == a).select(F.col("value").alias("_v"), F.col("code").alias("_c"))
        df = df.join(d, F.col(a).cast("string") == F.col("_v"), "left").withColumn(a, F.col("_c")).drop("_v", "_c")
    return df


def build_index(df: DataFrame, attr: str, row_id: str, chunk_rows: int = 1 << 16) -> DataFrame:
    """(value, chunk, doc_ids, df): sorted record lists, one for each range of row ids, so that no list is unbounded."""
    chunk = F.floor(F.col(row_id) / chunk_rows)
    return (
        df.filter(F.col(attr).isNotNull())
        .groupBy(F.col(attr).cast("string").alias("value"), chunk.alias("chunk"))
        .agg(F.sort_array(F.collect_list(row_id)).alias("doc_ids"))
        .withColumn("df", F.size("doc_ids"))
    )


def lookup(index: DataFrame, value: str) -> DataFrame:
    return index.filter(F.col("value") == value).select("chunk", "doc_ids")


def intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    """Records in both lists, chunk by chunk."""
    return a.join(b.withColumnRenamed("doc_ids", "_b"), "chunk").select("chunk", F.sort_array(F.array_intersect("doc_ids", "_b")).alias("doc_ids"))


def unite(a: DataFrame, b: DataFrame) -> DataFrame:
    """Records in either list."""
    return a.unionByName(b).groupBy("chunk").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("doc_ids")))).alias("doc_ids"))


def delta_encode(ids: Column) -> Column:
    """A sorted list as its first number and the gaps that follow."""
    return F.transform(ids, lambda x, i: F.when(i == 0, x).otherwise(x - F.get(ids, i - 1)))


def delta_decode(gaps: Column) -> Column:
    return F.transform(gaps, lambda x, i: F.aggregate(F.slice(gaps, F.lit(1), i + 1), F.lit(0).cast("long"), lambda s, g: s + g))


def golomb_parameter(gaps: np.ndarray) -> int:
    """About 0.69 times the mean gap, the best divisor for geometrically spread gaps."""
    return max(1, round(0.69 * float(gaps.mean()))) if len(gaps) else 1


def golomb_bytes(gaps: np.ndarray, m: int) -> bytes:
    """Golomb code of non-negative numbers: quotients in unary, remainders in truncated binary."""
    q, r = np.divmod(gaps.astype(np.int64), m)
    width = max(0, (m - 1).bit_length())
    short = (1 << width) - m
    bits = []
    for a, b in zip(q.tolist(), r.tolist(), strict=True):
        bits.append("1" * a + "0" + ("" if width == 0 else format(b, f"0{width - 1}b") if b < short and width > 1 else "" if b < short else format(b + short, f"0{width}b")))
    text = "".join(bits)
    pad = -len(text) % 8
    return (int("1" + text + "0" * pad, 2).to_bytes((len(text) + pad) // 8 + 1, "big"))[1:] if text else b""


def golomb_numbers(data: bytes, m: int, n: int) -> np.ndarray:
    """The ``n`` numbers that ``golomb_bytes`` coded with divisor ``m``."""
    text = "".join(format(b, "08b") for b in data)
    width, out, at = max(0, (m - 1).bit_length()), [], 0
    short = (1 << width) - m
    for _ in range(n):
        end = text.index("0", at)
        q, at, r = end - at, end + 1, 0
        if width:
            r = int(text[at : at + width - 1] or "0", 2)
            if r < short:
                at += width - 1
            else:
                r = int(text[at : at + width], 2) - short
                at += width
        out.append(q * m + r)
    return np.array(out, np.int64)


def front_encode(values: list[str], block: int = 16) -> list[list[tuple[int, str]]]:
    """Sorted strings in blocks: how much each shares with the one before it, and the rest."""
    out = []
    for b in range(0, len(values), block):
        before, coded = "", []
        for v in values[b : b + block]:
            k = 0
            while k < min(len(before), len(v)) and before[k] == v[k]:
                k += 1
            coded.append((k, v[k:]))
            before = v
        out.append(coded)
    return out


def front_decode(blocks: list[list[tuple[int, str]]]) -> list[str]:
    out = []
    for coded in blocks:
        before = ""
        for k, rest in coded:
            before = before[:k] + rest
            out.append(before)
    return out


def compress_index(index: DataFrame) -> DataFrame:
    """(value, chunk, n, m, payload): record lists as Golomb-coded gaps."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for value, chunk, ids in zip(pdf["value"], pdf["chunk"], pdf["doc_ids"], strict=True):
                ids = np.asarray(ids, np.int64)
                gaps = np.diff(ids, prepend=ids[:1] * 0) - np.concatenate(([0], np.ones(len(ids) - 1, np.int64))) if len(ids) else ids
                m = golomb_parameter(gaps)
                out.append((value, chunk, len(ids), m, golomb_bytes(gaps, m)))
            yield pd.DataFrame(out, columns=["value", "chunk", "n", "m", "payload"])

    return index.select("value", "chunk", "doc_ids").mapInPandas(run, "value string, chunk bigint, n int, m bigint, payload binary")


def decompress_index(packed: DataFrame) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            lists = []
            for n, m, data in zip(pdf["n"], pdf["m"], pdf["payload"], strict=True):
                gaps = golomb_numbers(data, m, n)
                lists.append(np.cumsum(gaps + np.concatenate(([0], np.ones(len(gaps) - 1, np.int64)))) if n else gaps)
            yield pd.DataFrame({"value": pdf["value"], "chunk": pdf["chunk"], "doc_ids": lists})

    return packed.mapInPandas(run, "value string, chunk bigint, doc_ids array<bigint>")


def front_coded_bytes(df: DataFrame, column: str, block: int = 16) -> DataFrame:
    """(values, raw_bytes, coded_bytes) of a column's dictionary, sorted in ranges and front-coded in each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = raw = coded = 0
        for b in batches:
            values = b.column(0).to_pylist()
            n, raw = n + len(values), raw + sum(len(v.encode()) for v in values)
            coded += sum(1 + len(rest.encode()) for blk in front_encode(values, block) for _, rest in blk)
        yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in (n, raw, coded)], names=["values", "raw_bytes", "coded_bytes"])

    distinct = df.select(F.col(column).alias("v")).dropna().distinct()
    ordered = distinct.repartitionByRange("v").sortWithinPartitions("v")
    return ordered.mapInArrow(run, "values long, raw_bytes long, coded_bytes long").agg(*[F.sum(c).alias(c) for c in ("values", "raw_bytes", "coded_bytes")])


def compression_report(df: DataFrame, attr: str, row_id: str) -> DataFrame:
    """(records, raw_bytes, list_bytes, coded_bytes): the column's text, its plain record lists, and the coded ones."""
    index = build_index(df, attr, row_id)
    packed = compress_index(index)
    plain = df.agg(F.count(attr).alias("records"), F.sum(F.octet_length(F.col(attr).cast("string"))).alias("raw_bytes"))
    coded = packed.agg(F.sum(F.col("n") * 8).cast("bigint").alias("list_bytes"), F.sum(F.octet_length("payload")).alias("coded_bytes"))
    return plain.join(coded)  # one row each


def top_values(df: DataFrame, attr: str, k: int) -> DataFrame:
    """The k largest values of one column; ties and nulls last."""
    return df.select(attr).orderBy(F.col(attr).desc_nulls_last()).limit(k)
