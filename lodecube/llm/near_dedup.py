"""Near-duplicate documents: SuperMinHash signatures, banding, exact verification, union of verified links.

Documents are linked if the Jaccard similarity of their shingle sets reaches the threshold. Equal sets are one class,
represented by its smallest doc_id; only representatives are banded and compared. Within a bucket nobody emits all
pairs: members are first tested against one hub (the member with most company over all bands, which is the common
ancestor in a family of copies), then only members of *different* components meet, in blocks. Every reported link was confirmed
on full shingle sets; pairs inside one component need no test because they can't change the result.

With 32 bands of 4 rows a pair at the threshold 0.8 shares no bucket with probability (1 - 0.8**4)**32 = 5e-8.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .shingles import band_keys, blocks, mix, shingle_sets, super_minhash, utf8
from .workspace import materialize, text_batches, tidy

BITMAP = 1 << 26  # bits of the fixed-size prefilter: 8 MB; when it fills up, it only passes more rows on


def _features(width: int, bands: int, rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, (data, to) = batch.column("doc_id"), utf8(batch.column("text"))
            for a, b in blocks(to):
                sets, at = shingle_sets(data, to[a : b + 1], width)
                n = np.diff(at)
                total = [np.concatenate(([np.uint64(0)], np.cumsum(mix(sets + np.uint64(k)), dtype=np.uint64))) for k in (1, 2)]
                d1, d2 = ((t[at[1:]] - t[at[:-1]]).view(np.int64) for t in total)
                keys = band_keys(super_minhash(sets, at, bands * rows), rows)
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.slice(a, b - a),
                        pa.array(n.astype(np.int64)),
                        pa.array(d1),
                        pa.array(d2),
                        pa.ListArray.from_arrays(pa.array(np.arange(0, (b - a + 1) * bands, bands, dtype=np.int32)), pa.array(keys.reshape(-1))),
                    ],
                    names=["doc_id", "n_shingles", "d1", "d2", "bands"],
                )

    return tidy("near_dedup", run)


def _sets(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, (data, to) = batch.column("doc_id"), utf8(batch.column("text"))
            for a, b in blocks(to):
                sets, at = shingle_sets(data, to[a : b + 1], width)
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(a, b - a), pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(sets.view(np.int64)))],
                    names=["doc_id", "shingles"],
                )

    return tidy("near_dedup", run)


def _in_bitmap(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """Rows of docs whose id may be in ``ids``: a bitmap of fixed size, built by the executors, read by a broadcast join."""
    bit = F.pmod(F.xxhash64("doc_id"), F.lit(BITMAP))
    words = (
        ids.select(bit.alias("bit"))
        .groupBy(F.shiftright("bit", 6).alias("word"))
        .agg(F.bit_or(F.expr("shiftleft(1L, cast(bit & 63 as int))")).alias("bits"))
    )
    return (
        docs.withColumn("bit", bit)
        .withColumn("word", F.shiftright("bit", 6))
        .join(F.broadcast(words), "word")
        .filter(F.expr("(shiftrightunsigned(bits, cast(bit & 63 as int)) & 1) = 1"))
        .select("doc_id", "text")
    )


def _confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that reach the threshold on their full sets."""
    one = sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("sb"))
    two = sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("sa"))
    both = F.size(F.array_intersect("sa", "sb"))
    return (
        pairs.join(one, "b")
        .join(two, "a")
        .select("a", "b", both.alias("both"), (F.size("sa") + F.size("sb")).alias("sum"))
        .filter(F.lit(100) * F.col("both") >= F.lit(percent) * (F.col("sum") - F.col("both")))
        .select("a", "b")
    )


def _block_links(percent: int):
    """For rows of two blocks, links between members with different labels; one for each pair of labels suffices."""

    def unpack(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        members = column.flatten()
        lists = members.field("shingles")
        sizes = np.diff(lists.offsets.to_numpy())
        return (
            np.concatenate(([0], np.cumsum(column.value_lengths().to_numpy()))),
            members.field("rep").to_numpy(),
            members.field("label").to_numpy(),
            np.concatenate(([0], np.cumsum(sizes))),
            lists.flatten().to_numpy(),
        )

    def dense(owner: np.ndarray, place: np.ndarray, members: int, lo: int, hi: int) -> np.ndarray:
        out = np.zeros((members, hi - lo), np.float32)
        inside = (place >= lo) & (place < hi)
        out[owner[inside], place[inside] - lo] = 1
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = [], []
            one, two = unpack(batch.column("m1")), unpack(batch.column("m2"))
            for r in range(batch.num_rows):
                sides = []
                for at, rep, label, cut, items in (one, two):
                    i, j = at[r], at[r + 1]
                    sizes = np.diff(cut[i : j + 1])
                    sides.append((rep[i:j], label[i:j], sizes, np.repeat(np.arange(j - i), sizes), items[cut[i] : cut[j]]))
                (rep1, label1, n1, own1, items1), (rep2, label2, n2, own2, items2) = sides
                common = np.intersect1d(items1, items2)
                shared = np.zeros((len(rep1), len(rep2)), np.float32)
                if len(common):
                    parts = []
                    for own, items in ((own1, items1), (own2, items2)):
                        place = np.minimum(np.searchsorted(common, items), len(common) - 1)
                        hit = common[place] == items
                        parts.append((own[hit], place[hit]))
                    for lo in range(0, len(common), 16384):  # bounds memory however long the texts
                        hi = min(lo + 16384, len(common))
                        shared += dense(*parts[0], len(rep1), lo, hi) @ dense(*parts[1], len(rep2), lo, hi).T
                both = shared.astype(np.int64)
                ok = (100 * both >= percent * (n1[:, None] + n2[None, :] - both)) & (label1[:, None] != label2[None, :])
                x, y = np.nonzero(ok)
                if len(x):
                    _, some = np.unique(np.stack([label1[x], label2[y]]), axis=1, return_index=True)
                    a.append(rep1[x[some]])
                    b.append(rep2[y[some]])
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c) if c else [], pa.int64()) for c in (a, b)], names=["a", "b"])

    return tidy("near_dedup", run)


def _confirm_blocks(open_: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links between members of one bucket whose labels differ, from ``open_(key, rep, n_shingles, label, family)``.

    Members are put in blocks of about a hundred by family (their busiest hub); those with the family's main label
    have blocks of their own. Blocks that meet in some bucket are compared as a whole, so the tables hold a row for a
    pair of blocks, never for a pair of documents; blocks of one and the same label aren't compared.
    """
    members = open_.select("rep", "label", "family", "n_shingles").distinct()
    counts = members.groupBy("family", "label").count()
    main = counts.groupBy("family").agg(F.max_by("label", F.struct("count", -F.col("label"))).alias("main"))
    members = members.join(main, "family").withColumn("is_main", F.col("label") == F.col("main"))
    sized = members.groupBy("family", "is_main").agg(F.greatest(F.ceil(F.count("*") / 96), F.ceil(F.sum("n_shingles") / 200_000)).alias("k"))
    placed = materialize(
        members.join(sized, ["family", "is_main"]).select(
            "rep", "label", F.when(F.col("is_main"), F.col("label")).alias("only"), F.xxhash64("family", "is_main", F.pmod(F.xxhash64("rep"), F.col("k"))).alias("block")
        ),
        "blocks",
    )
    where = open_.select("key", "rep").join(placed, "rep").select("key", "block", "only").distinct()
    x, y = where.alias("x"), where.alias("y")
    pairs = (
        x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.block") <= F.col("y.block")) & F.coalesce(F.col("x.only") != F.col("y.only"), F.lit(True)))
        .select(F.col("x.block").alias("b1"), F.col("y.block").alias("b2"))
        .distinct()
    )
    packed = materialize(
        placed.join(sets.withColumnRenamed("doc_id", "rep"), "rep").groupBy("block").agg(F.collect_list(F.struct("rep", "label", "shingles")).alias("members")), "packed"
    )
    met = pairs.join(packed.select(F.col("block").alias("b1"), F.col("members").alias("m1")), "b1").join(packed.select(F.col("block").alias("b2"), F.col("members").alias("m2")), "b2")
    return met.select("m1", "m2").mapInArrow(_block_links(percent), "a long, b long").distinct()


def near_duplicates(docs: DataFrame, *, width: int = 5, percent: int = 80, bands: int = 32, rows: int = 4) -> DataFrame:
    """One row per row of ``docs(doc_id, text)``: doc_id, n_shingles, class_id, component_id, kept.

    ``class_id`` is the smallest doc_id with the same shingle set, ``component_id`` the smallest reachable over links of
    at least ``percent`` % similarity. Texts that are null, empty or without words have empty sets and are linked with
    nothing; texts of fewer than ``width`` words have one shingle. A null doc_id takes no part: its component is null
    and it is kept. Rows that repeat a doc_id are one document. Other columns are ignored; empty tables give no rows.
    """
    text_batches(docs.sparkSession)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    features = materialize(
        docs.mapInArrow(_features(width, bands, rows), "doc_id long, n_shingles long, d1 long, d2 long, bands array<long>"), "features"
    )
    usable = features.filter("doc_id is not null and n_shingles > 0")
    classes = materialize(
        usable.groupBy("d1", "d2", "n_shingles").agg(F.min("doc_id").alias("rep"), F.first("bands").alias("bands")), "classes"
    )
    members = classes.select("rep", "n_shingles", F.explode("bands").alias("key"))
    shared = members.groupBy("key").agg(F.count("*").alias("size")).filter("size > 1")  # counted within tasks first, also for a hot key
    buckets = materialize(members.join(shared, "key").select("rep", "n_shingles", "key", "size"), "buckets")
    company = buckets.groupBy("rep").agg(F.sum("size").alias("company"))
    sets = materialize(
        _in_bitmap(docs, company.select(F.col("rep").alias("doc_id")))
        .mapInArrow(_sets(width), "doc_id long, shingles array<long>")
        .join(company.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi"),
        "sets",
    )

    ranked = buckets.join(company, "rep")
    hubs = ranked.groupBy("key").agg(F.max_by("rep", F.struct("company", -F.col("rep"))).alias("hub"), F.max_by("n_shingles", F.struct("company", -F.col("rep"))).alias("hub_n"), F.max("company").alias("hub_company"))
    near_size = lambda x, y: F.lit(100) * F.least(x, y) >= F.lit(percent) * F.greatest(x, y)
    star = (
        buckets.join(hubs, "key")
        .filter((F.col("hub") != F.col("rep")) & near_size(F.col("n_shingles"), F.col("hub_n")))
        .select(F.col("hub").alias("a"), F.col("rep").alias("b"))
        .distinct()
    )
    links = materialize(_confirm(star, sets, percent), "links")
    first = connected_components(links)

    # what can still join two components: members of one bucket with different labels
    labelled = buckets.join(first.withColumnRenamed("v", "rep"), "rep", "left").withColumn("label", F.coalesce("label", "rep"))
    mixed = labelled.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo < hi").select("key")
    families = (
        buckets.join(hubs.select("key", "hub", "hub_company"), "key").groupBy("rep").agg(F.max_by("hub", F.struct("hub_company", -F.col("hub"))).alias("family"))
    )
    open_ = materialize(labelled.join(mixed, "key").join(families, "rep").select("key", "rep", "n_shingles", "label", "family"), "open")
    more = materialize(_confirm_blocks(open_, sets, percent), "links", batch_rows=2)
    # components of components: contract the first labels, then join what the second round found
    to_label = first.select(F.col("v"), F.col("label"))
    contracted = (
        more.join(to_label.select(F.col("v").alias("a"), F.col("label").alias("la")), "a", "left")
        .join(to_label.select(F.col("v").alias("b"), F.col("label").alias("lb")), "b", "left")
        .select(F.coalesce("la", "a").alias("a"), F.coalesce("lb", "b").alias("b"))
    )
    second = connected_components(contracted)
    found = (
        classes.select("d1", "d2", "n_shingles", "rep")
        .join(to_label.select(F.col("v").alias("rep"), F.col("label").alias("l1")), "rep", "left")
        .withColumn("l1", F.coalesce("l1", "rep"))
        .join(second.select(F.col("v").alias("l1"), F.col("label").alias("l2")), "l1", "left")
        .select("d1", "d2", "n_shingles", F.col("rep").alias("class_id"), F.coalesce("l2", "l1").alias("component_id"))
    )
    return (
        features.select("doc_id", "n_shingles", "d1", "d2")
        .join(found, ["d1", "d2", "n_shingles"], "left")
        .select(
            "doc_id",
            "n_shingles",
            F.when(F.col("doc_id").isNotNull(), F.coalesce("class_id", "doc_id")).alias("class_id"),
            F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"),
        )
        .withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
    )


def drop_near_duplicates(docs: DataFrame, **parameters) -> DataFrame:
    """``docs`` without the documents of each component but its smallest doc_id; all columns stay."""
    rejected = near_duplicates(docs, **parameters).filter(~F.col("kept")).select(F.col("doc_id").alias("_rejected")).distinct()
    return docs.join(rejected, docs["doc_id"] == F.col("_rejected"), "left_anti")
