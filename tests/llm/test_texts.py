"""Near duplicates, toxicity, decontamination, packing, licences, the pipeline."""

import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from lodecube.llm import packing, shingles, toxicity
from lodecube.llm.components import connected_components
from lodecube.llm.decontaminate import drop_contaminated, find_leaks, lcs_length, _masks
from lodecube.llm.licenses import TEMPLATES, scan_licenses
from lodecube.llm.near_dedup import _features, _sets, drop_near_duplicates, near_duplicates
from lodecube.llm.packing import default_tokenizer, encoder, pack_documents, pack_pieces, packing_plan, sequences, token_pieces
from lodecube.llm.toxicity import build_index, fit_toxicity, held_out, score_toxicity

SCHEMA = "doc_id long, text string"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
ODD = [(1, None), (2, ""), (3, " \n\t"), (4, "one"), (5, "One"), (6, "two words"), (7, "two  WORDS"), (7, "two  WORDS"), (None, "two words"), (8, "w " * 60000)]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and very long texts, repeated rows, and columns with names that clash."""
    return spark.createDataFrame([(*r, 0.5, "x") for r in ODD], SCHEMA + ", score double, label string")


def brute_components(docs, width, percent):
    def grams(t):
        w = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "").split()
        return {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()

    sets = {i: grams(t) for i, t in docs}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for i in ids:
        for j in ids:
            if i < j and sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}, {i: len(s) for i, s in sets.items()}


def families(seed=5, many=4, size=40):
    rnd = random.Random(seed)
    words = [f"w{i}" for i in range(2000)]
    out = []
    for _ in range(many):
        base = [rnd.choice(words) for _ in range(100)]
        for _ in range(size):
            t = list(base)
            for _ in range(rnd.choice([0, 0, 1, 3, 5, 7, 9])):
                t[rnd.randrange(len(t))] = rnd.choice(words)
            out.append(" ".join(t))
    rnd.shuffle(out)
    return list(enumerate(out))


@pytest.mark.parametrize("width", [2, 5])
def test_near_duplicates_against_all_pairs(spark, width):
    docs = families()
    label, n = brute_components(docs, width, 80)
    got = near_duplicates(spark.createDataFrame(docs, SCHEMA), width=width).collect()
    assert {r.doc_id: r.component_id for r in got} == label
    assert all(r.n_shingles == n[r.doc_id] and r.kept == (r.doc_id == r.component_id) for r in got)


def test_near_duplicates_of_odd_rows(spark, odd):
    got = near_duplicates(odd, width=2).collect()
    assert len(got) == len(ODD)
    by = {r.doc_id: r for r in got if r.doc_id is not None}
    assert [by[i].n_shingles for i in range(1, 9)] == [0, 0, 0, 1, 1, 1, 1, 1]
    assert [by[i].component_id for i in range(1, 9)] == [1, 2, 3, 4, 4, 6, 6, 8]
    none = next(r for r in got if r.doc_id is None)
    assert none.component_id is None and none.kept
    assert near_duplicates(odd.limit(0)).count() == 0
    left = drop_near_duplicates(odd, width=2)
    assert left.columns == odd.columns and {r.doc_id for r in left.collect()} == {1, 2, 3, 4, 6, 8, None}


def test_signatures_estimate_similarity():
    rng = np.random.default_rng(1)
    for share in (20, 100, 180):
        a = rng.integers(0, 2**62, 400).astype(np.uint64)
        b = a.copy()
        b[:share] = rng.integers(0, 2**62, share)
        s = shingles.super_minhash(np.concatenate([a, b]), np.array([0, 400, 800]), 128)
        assert abs((s[0] == s[1]).mean() - (400 - share) / (400 + share)) < 0.13
        assert (s[0] >> 24 < 128).all()


def test_words_end_where_the_contract_says():
    texts = [None, "", "a\tB\x0bc\x0cd\re\nf g", "é x", "no\x1cbreak\u2003here", "x" * 3000000]
    data, at = shingles.utf8(pa.array(texts))
    _, words = shingles.word_hashes(data, at)
    assert np.diff(words).tolist() == [0, 0, 7, 2, 1, 1]


def test_components_of_a_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(30)] + [(50, 51), (51, 50), (60, 60)], "a long, b long")
    got = {r.v: r.label for r in connected_components(edges).collect()}
    assert got == {**dict.fromkeys(range(31), 0), 50: 50, 51: 50, 60: 60}


def test_block_max_search_is_exact(monkeypatch):
    rng = np.random.default_rng(2)
    weight = rng.random(40) ** 4 + 1e-4  # as uneven as learnt weights
    vectors = [(np.sort(rng.choice(40, rng.integers(1, 6), replace=False)), rng.integers(1, 4, 5)) for _ in range(900)]
    vectors = [(t, n[: len(t)]) for t, n in vectors] + [(np.empty(0, np.int64), np.empty(0, np.int64))]
    for size in (4, 64):
        monkeypatch.setattr(toxicity, "BLOCK_ENTRIES", size)
        index = build_index(vectors, np.zeros(len(vectors)), np.arange(len(vectors)), weight)
        entry, share = index.postings >> 32, index.postings.view("<f4")[::2].astype(float)
        dense = np.zeros((len(index.size), 40))
        dense[entry, np.repeat(np.arange(40), np.diff(index.run_at[index.term_at]))] = share
        assert index.size.sum() == 900 and np.allclose((dense**2).sum(axis=1), 1)
        for t, n in vectors[:80]:
            w = toxicity.unit(t, n, weight)
            full = dense[:, t] @ w
            kth = np.sort(full)[-25]
            entries, cosines = index.nearest(t, w, 25)
            assert set(entries.tolist()) == set(np.flatnonzero((full > kth - 1e-9) & (full > 0)).tolist()) and np.allclose(full[entries], cosines)


def brute_toxicity(docs, labels, model):
    """Scores of every document against every example, by plain dictionaries; only the calibration curve is the model's."""
    text = {r.doc_id: r.text or "" for r in docs.select("doc_id", "text").collect()}
    learnt = {r.doc_id: r.toxic for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 != 2 and r.doc_id in text}
    counts = {i: Counter("".join(c if ord(c) >= 128 or c.isalnum() else " " for c in t).translate(LOWER).split()) for i, t in text.items()}
    n, p = Counter(w for i in learnt for w in counts[i]), Counter(w for i, y in learnt.items() if y for w in counts[i])
    rows, toxic = len(learnt), sum(learnt.values())
    assert len(n) == len(model.vocabulary) and rows == model.index.size.sum() > 40

    def weight(w):
        a, b, c, e = p[w], n[w] - p[w], toxic - p[w], rows - toxic - n[w] + p[w]
        return (np.log((1 + rows) / (1 + n[w])) + 1) * max((a * e - b * c) ** 2 / ((a + b) * (c + e) * (a + c) * (b + e)), 1e-3 / rows)

    weights = {w: weight(w) for w in n}

    def vector(i):
        v = {w: (1 + np.log(k)) * weights[w] for w, k in counts[i].items() if w in n}
        size = np.sqrt(sum(x * x for x in v.values()))
        return {w: x / size for w, x in v.items()}

    units = {i: vector(i) for i in counts}
    kinds: dict = {}
    for i in learnt:
        kinds.setdefault(frozenset(counts[i].items()), []).append(i)
    scores = {}
    for i, v in units.items():
        near = sorted(((sum(x * units[g[0]].get(w, 0) for w, x in v.items()), g) for g in kinds.values()), key=lambda x: -x[0])
        near = [(c, g) for c, g in near if c > 0 and c >= near[min(25, len(near)) - 1][0] - 1e-9]
        close = [1 / (1.05 - min(c, 1)) for c, _ in near]
        up, down = sum(c * sum(learnt[j] for j in g) for c, (_, g) in zip(close, near)), sum(c * len(g) for c, (_, g) in zip(close, near))
        raw = (up + model.prior) / (down + 1) if sum(close) >= 1 else model.prior
        scores[i] = float(np.interp(raw, *model.knots))
    return scores


def test_toxicity_scores_against_all_pairs(spark):
    d = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text"), spark.read.parquet(f"{d}/labels.parquet")
    model = fit_toxicity(docs, labels)
    got = {r.doc_id: r.toxicity_score for r in score_toxicity(docs, model).collect()}
    assert len(got) == 1000 and got == pytest.approx(brute_toxicity(docs, labels, model), abs=2e-4)


def test_toxicity_on_held_out_rows(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    got = score_toxicity(docs, fit_toxicity(docs, labels)).join(labels.select("doc_id", "toxic"), "doc_id").filter(held_out(F.col("doc_id"))).select("toxic", "toxicity_score", "toxicity_predicted").toPandas()
    y = got["toxic"] == 1
    assert ((got["toxicity_predicted"] == 1) & y).sum() / y.sum() > 0.9
    assert (got["toxicity_predicted"][~y] == 1).mean() < 0.02
    assert ((got["toxicity_score"] - y) ** 2).mean() < 0.02  # calibrated: the base rate alone gives 0.1


def test_toxicity_of_odd_rows(spark, odd):
    labels = spark.createDataFrame([(4, 1), (4, None), (None, 1), (77, 0)], "doc_id long, toxic int")
    got = score_toxicity(odd, fit_toxicity(odd, labels))
    assert got.count() == len(ODD) and got.filter("toxicity_score between 0 and 1").count() == len(ODD)
    none = fit_toxicity(odd, labels.limit(0))
    assert {r.toxicity_score for r in score_toxicity(odd, none).collect()} == {0.5}
    assert score_toxicity(odd.limit(0), none).count() == 0


def test_longest_common_subsequence():
    def plain(a, b):
        row = [0] * (len(b) + 1)
        for x in a:
            new = [0]
            for j, y in enumerate(b):
                new.append(row[j] + 1 if x == y else max(row[j + 1], new[-1]))
            row = new
        return row[-1]

    rnd = random.Random(4)
    for _ in range(200):
        a, b = [rnd.randrange(6) for _ in range(rnd.randrange(1, 30))], [rnd.randrange(6) for _ in range(rnd.randrange(30))]
        assert lcs_length(b, _masks(a), len(a)) == plain(a, b)


def test_leaks_are_found_and_clean_documents_stay(spark):
    d = "/root/testdata/sf0.01"
    docs, bench = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/benchmark.parquet")
    texts = {r.item_id: " ".join(r.text.split()) for r in bench.collect()}
    truth = {(r.doc_id, i) for r in docs.collect() for i, t in texts.items() if t in " ".join(r.text.split())}
    got = {(r.doc_id, r.item_id) for r in find_leaks(docs, bench).filter("contaminated").collect()}
    assert len(truth) > 10 and len(truth & got) >= 0.97 * len(truth)
    bad = {i for i, _ in got}
    clean = {r.doc_id for r in docs.select("doc_id").collect()} - {i for i, _ in truth}
    assert len(bad & clean) <= 3
    left = drop_contaminated(docs, bench)
    assert left.columns == docs.columns and left.count() == docs.count() - len(bad)


def test_paraphrased_leak(spark):
    rnd = random.Random(9)
    words = [f"t{i}" for i in range(400)]
    item = [rnd.choice(words) for _ in range(40)]
    changed = [w if k % 6 else f"other{k}" for k, w in enumerate(item)]
    docs = [(1, " ".join(changed)), (2, None), (3, "")] + [(10 + i, " ".join(rnd.choice(words) for _ in range(80))) for i in range(60)]
    items = spark.createDataFrame([(1, " ".join(item)), (2, None), (3, "")], "item_id long, text string")
    got = find_leaks(spark.createDataFrame(docs, SCHEMA), items).filter("contaminated").collect()  # as registered
    assert [(r.doc_id, r.item_id) for r in got] == [(1, 1)]
    assert find_leaks(spark.createDataFrame(docs, SCHEMA), items.limit(0)).count() == 0
    assert find_leaks(spark.createDataFrame(docs, SCHEMA).limit(0), items).count() == 0


def brute_leaks(docs, items):
    """Every passage against every item by its longest common subsequence alone: (doc_id, item_id) to its share."""
    masks, want = {i: _masks(w) for i, w in items.items()}, {}
    for r in docs.select("doc_id", "text").collect():
        words = plain_words(r.text)
        for first in range(0, len(words), 24):
            for i, w in items.items():
                near = words[max(0, first - len(w)) : first + 48 + len(w)]
                if sum(x in masks[i] for x in near) >= 0.6 * len(w):
                    lcs = lcs_length(near, masks[i], len(w)) / len(w)
                    if lcs >= 0.6:
                        want[r.doc_id, i] = max(lcs, want.get((r.doc_id, i), 0))
    return want


def plain_words(text):
    return "".join(c if ord(c) >= 128 or c.isalnum() else " " for c in text or "").translate(LOWER).split()


def test_leaks_against_all_passages(spark):
    d = "/root/testdata/sf0.001"
    docs, bench = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/benchmark.parquet")
    items, rnd = {r.item_id: plain_words(r.text) for r in bench.collect()}, random.Random(6)
    own = [r.text for r in docs.filter("length(text) between 200 and 800").orderBy("doc_id").limit(40).collect()]
    changed = [(10_000 + i, f"{own[i % len(own)]} {' '.join(x if rnd.random() > (i % 5) / 10 else f'z{k}' for k, x in enumerate(w))} {own[(i + 7) % len(own)]}") for i, w in items.items()]
    docs = docs.select("doc_id", "text").union(spark.createDataFrame(changed, SCHEMA))
    want = brute_leaks(docs, items)
    got = {(r.doc_id, r.item_id): r.lcs for r in find_leaks(docs, bench).collect()}
    assert len(want) > 30 and set(got) <= set(want) and all(got[k] <= want[k] for k in got)
    assert len(got) >= 0.9 * len(want) and all(k in got for k, v in want.items() if v >= 0.8)


def test_leaking_rows_are_dropped_by_their_text(spark):
    item = " ".join(f"k{i}" for i in range(30))
    rows = [(None, f"before {item} after", "a"), (1, item, "b"), (1, "clean words only", "c"), (2, None, "d"), (2, "", "e"), (3, "w " * 60000, "f"), (1, item, "g")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, _rejected string")
    left = drop_contaminated(docs, spark.createDataFrame([(7, item)], "item_id long, text string"))
    assert left.columns == docs.columns and sorted(r._rejected for r in left.collect()) == ["c", "d", "e", "f"]


def test_hot_and_common_items_are_found(spark):
    rnd = random.Random(11)
    words, common = [f"t{i}" for i in range(3000)], [f"c{i}" for i in range(60)]
    texts = {1: rnd.sample(words, 40), 2: rnd.choices(common, k=70), 3: rnd.choices(words, k=40)}
    texts[4] = texts[1][:20] + rnd.sample(words, 20)  # shares half of its words with the hot item
    docs = [(i, " ".join(rnd.choices(words, k=5) + texts[1])) for i in range(100)]
    docs += [(100 + i, " ".join(rnd.choices(common, k=60) + rnd.choices(words, k=60))) for i in range(200)]
    docs += [(400 + k, " ".join(w if n % 4 else f"x{n}" for n, w in enumerate(texts[k]))) for k in texts]
    docs += [(500, " ".join(common * 30 + texts[2] + common * 30)), (501, None), (502, "")]
    got = find_leaks(spark.createDataFrame(docs, SCHEMA), spark.createDataFrame([(k, " ".join(w)) for k, w in texts.items()], "item_id long, text string"))
    got = {(r.doc_id, r.item_id): r.lcs for r in got.collect()}
    want = {(i, k): lcs_length(t.split(), _masks(w), len(w)) / len(w) for i, t in docs if t and i != 500 for k, w in texts.items()}
    want = {k: v for k, v in want.items() if v >= 0.6}
    assert got.pop((500, 2)) == 1
    assert len(want) >= 104 and got == want


@pytest.mark.parametrize("task", [_features(5, 32, 4), _sets(5)])
def test_a_worker_forgets_what_another_operator_kept(task):
    encoder(default_tokenizer())(["some words"])
    assert packing._encoders
    batch = pa.RecordBatch.from_pydict({"doc_id": pa.array([1], pa.int64()), "text": ["one two three four five six"]})
    assert sum(b.num_rows for b in task(iter([batch]))) == 1
    assert not packing._encoders
    assert encoder(default_tokenizer())(["some words"]) == encoder(default_tokenizer())(["some words"])


def test_tokens_equal_the_tokenizer():
    from tokenizers import Tokenizer

    t, encode, rnd = Tokenizer.from_file(default_tokenizer()), encoder(default_tokenizer()), random.Random(1)
    alphabet = ["a", "B", "é", "ß", "É", " ", "\n", ".", ",", "!", "'s", "'", "3", "_", "\t", "don't", "<|endoftext|>", "Σ", "İ", "e\u0301", "\xa0"]
    texts = ["".join(rnd.choice(alphabet) for _ in range(rnd.randrange(14))) for _ in range(5000)]
    assert encode(texts) == [np.array(e.ids, "<u4").tobytes() for e in t.encode_batch(texts, add_special_tokens=False)]


@pytest.mark.parametrize("capacity", [3, 10, 64])
def test_plan_places_everything_once(capacity):
    rng = np.random.default_rng(capacity)
    lengths = rng.integers(1, capacity + 1, 500)
    runs, bins = packing_plan(np.bincount(lengths, minlength=capacity + 1))
    fill = {}
    for length, first, at, each, offset in runs.tolist():
        after = runs[(runs[:, 0] == length) & (runs[:, 1] > first), 1]
        end = int(after.min()) if len(after) else int((lengths == length).sum())
        for n in range(end - first):
            fill.setdefault(at + n // each, []).append((offset + n % each * length, length))
    assert len(fill) == bins and sum(map(len, fill.values())) == 500
    for pieces in fill.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= capacity
        assert sum(length > capacity / 3 for _, length in pieces) <= 2
    assert bins <= -(-lengths.sum() // capacity) * 1.25 + 2


def test_packed_documents_round_trip(spark, odd):
    pieces = token_pieces(odd, tokenizer=default_tokenizer(), capacity=64, with_ids=True)
    packed = pack_pieces(pieces, 64).collect()
    assert len({(r.sequence_id, r.offset) for r in packed}) == len(packed)
    assert all(zlib.crc32(np.array(r.ids, "<u4").tobytes()) == r.ids_crc32 and r.length == len(r.ids) for r in packed)
    assert {r.length for r in packed if r.doc_id in (1, 2, 3)} == {1}
    seq = {r.sequence_id: r.ids for r in sequences(pack_pieces(pieces, 64)).collect()}
    assert all(seq[r.sequence_id][r.offset : r.offset + r.length] == r.ids for r in packed)
    assert pack_documents(odd.limit(0)).count() == 0


def test_licences_of_odd_rows(spark, odd):
    assert scan_licenses(odd).count() == 0 and scan_licenses(odd.limit(0)).count() == 0
    docs = spark.createDataFrame([(1, "x y z\nReleased under the MIT License.\nmore"), (2, "released UNDER the, mit license"), (3, "Released under the license")], SCHEMA)
    assert sorted((r.doc_id, r.license, r.dice) for r in scan_licenses(docs).collect()) == [(1, "MIT", 1.0), (2, "MIT", 1.0)]


def test_repeated_rows_count_once(spark):
    docs = spark.createDataFrame([(1, "x\nReleased under the MIT License")] * 2 + [(1, "y\nReleased under the MIT License")], SCHEMA)
    assert [(r.license, r.n_units) for r in scan_licenses(docs).collect()] == [("MIT", 3)]  # the line and two texts


def test_licence_lines_of_the_tables_are_found(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).filter("line rlike '(?i)licen[cs]ed? under|rights reserved|the MIT License'")
    assert {r.doc_id for r in lines.collect()} == {r.doc_id for r in scan_licenses(docs).collect()}
    got = scan_licenses(lines.filter("length(line) < 100").select(F.monotonically_increasing_id().alias("doc_id"), F.col("line").alias("text")))
    assert got.select("doc_id").distinct().count() == lines.filter("length(line) < 100").count() > 20
    best = {r.unit: r.license for r in got.orderBy("dice").collect()}
    assert best["This work is licensed under the GNU General Public License, version 3."] == "GPL-3.0" and best["Licensed under CC BY-NC 4.0."] == "CC-BY-NC-4.0-short"


def test_long_units_of_few_bigrams_against_all_pairs(spark):
    mit = "Released under the MIT License"
    docs = [(1, "All rights reserved. " * 200), (2, f"{'* ' * 700}{mit}{' *' * 700}"), (3, f"{mit}\n" * 300), (4, "no notice " * 600)]
    # each text is one unit here, or lines that say the same as the whole
    grams = lambda t: {tuple(w[i : i + 2]) for w in ["".join(c if c.isalnum() else " " for c in t.lower()).split()] for i in range(max(len(w) - 1, 1))}
    want = {}
    for i, t in docs:
        for k, v in TEMPLATES.items():
            d = max(2 * len(grams(u) & grams(v)) / (len(grams(u)) + len(grams(v))) for u in {t, *t.split("\n")} if grams(u) != {()})
            if d >= 0.8:
                want[i, k] = d
    got = {(r.doc_id, r.license): r.dice for r in scan_licenses(spark.createDataFrame(docs, SCHEMA)).collect()}
    assert want[1, "All-rights-reserved"] == pytest.approx(0.8) and {k[0] for k in want} == {1, 2, 3} and got == pytest.approx(want)


def test_licences_within_lines_and_over_them(spark):
    fill = " ".join(f"w{i}" for i in range(150))
    docs = [
        (1, f"{fill} Released under the MIT License. {fill}"), (2, f"{fill}\nReleased under\nthe MIT\nLicense {fill}"), (3, f"{fill} {fill[:400]} All rights reserved; {fill} all RIGHTS reserved {fill}"),
        (4, f"{fill} This work is licensed under the GNU General Public License, version 3. {fill}"), (5, fill), (6, "Released under the MIT License\n" + f"{fill} released under the MIT license {fill}"),
    ]
    got = {(r.doc_id, r.license): (r.dice, r.n_units) for r in scan_licenses(spark.createDataFrame(docs, SCHEMA)).collect()}
    assert {k: got[k] for k in ((1, "MIT"), (2, "MIT"), (3, "All-rights-reserved"), (4, "GPL-3.0"), (6, "MIT"))} == {(1, "MIT"): (1, 1), (2, "MIT"): (1, 1), (3, "All-rights-reserved"): (1, 2), (4, "GPL-3.0"): (1, 1), (6, "MIT"): (1, 1)}
    assert (4, "GPL") not in got and {i for i, _ in got} == {1, 2, 3, 4, 6}


def test_pipeline_stages_against_brute_force(spark):
    import corpus_pipeline

    d = "/root/testdata/sf0.001"
    docs, labels, bench = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels", "benchmark"))
    text = lambda df: {r.doc_id: r.text for r in df.collect()}
    stages, before = dict(corpus_pipeline.STAGES), docs
    assert list(stages) == ["toxicity", "near_dedup", "decontamination", "packing"]

    scores = brute_toxicity(docs, labels, fit_toxicity(docs, labels))
    after = stages["toxicity"](spark, before, d)
    assert after.columns == docs.columns and text(after) == {i: t for i, t in text(before).items() if scores[i] < 0.3}

    before = after
    label, _ = brute_components(list(text(before).items()), 5, 80)
    after = stages["near_dedup"](spark, before, d)
    assert after.columns == docs.columns and text(after) == {i: t for i, t in text(before).items() if label[i] == i}

    before = after
    items = {r.item_id: plain_words(r.text) for r in bench.collect()}
    bad = {i for (i, _), lcs in brute_leaks(before, items).items() if lcs >= 0.8}
    after = stages["decontamination"](spark, before, d)
    assert after.columns == docs.columns and bad and text(after) == {i: t for i, t in text(before).items() if i not in bad}

    from tokenizers import Tokenizer

    left, whole = text(after), Tokenizer.from_file(default_tokenizer())
    lengths = {i: len(whole.encode(t or "", add_special_tokens=False).ids) + 1 for i, t in left.items()}
    packed = stages["packing"](spark, after, d).collect()
    found, fill = {}, {}
    for r in packed:
        found[r.doc_id] = found.get(r.doc_id, 0) + r.length
        fill.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert found == lengths
    for pieces in fill.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 4096
    assert len(fill) <= 1.02 * sum(lengths.values()) / 4096 + 1
    assert sorted((r.doc_id, r.piece, r.length) for r in corpus_pipeline.run(spark, d).collect()) == sorted((r.doc_id, r.piece, r.length) for r in packed)
