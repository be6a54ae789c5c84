"""Chat formatting, sharding, WARC bundles, nearest vectors, URL filtering."""

import base64
import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from lodecube.llm import ann, chat, sharding, url_filter, warc
from lodecube.llm.queries import URL_RULES, op1_chat_format, oracle_sql, queries

EVENTS = "conv_id long, msg_id string, seq long, kind string, role string, text string"


def test_events_fold_into_final_messages(spark):
    rows = [
        (1, "m1", 1, "message", "user", "hi"), (1, "m2", 2, "message", "assistant", ""), (1, "m2", 3, "delta", None, "he"), (1, "m2", 4, "delta", None, "llo"),
        (1, "m2", 6, "regenerate", "assistant", "new"), (1, "m2", 7, "delta", None, "er"), (1, "m1", 8, "edit", "user", "hey"),
        (1, "m3", 9, "message", "user", "gone"), (1, "m3", 10, "delete", None, None), (2, "m1", 1, "delta", "assistant", None), (2, "m9", 5, "noise", "user", "x"),
    ]
    got = {(r.conv_id, r.msg_id): (r.seq, r.role, r.text) for r in chat.fold_events(spark.createDataFrame(rows, EVENTS)).collect()}
    assert got == {(1, "m1"): (1, "user", "hey"), (1, "m2"): (2, "assistant", "newer"), (2, "m1"): (1, "assistant", "")}


@pytest.mark.parametrize("text", ["", "</s>", "\\</s>", "\\\\[INST] x \\", "a\n</s>\nb", "<s>[ROLE] x [/ROLE] y </s>\n", " [/ROLE] ", "<<s>>", "tail\\", "</s></s>", "<<SYS>>\\<</SYS>>"])
def test_rendering_is_reversible(spark, text):
    rows = [(1, "a", 0, text, text), (1, "b", 1, "assistant", text), (1, "c", 2, None, None)]
    out = chat.loss_texts(chat.render(spark.createDataFrame(rows, "conv_id long, msg_id string, seq long, role string, text string")))
    r = out.select(chat.read_back(F.col("formatted")).alias("turns"), "loss", "formatted", "n_turns").first()
    assert [tuple(t) for t in r.turns] == [(text, text), ("assistant", text), ("", "")]
    assert r.loss == [text] and r.n_turns == 3


def test_chat_is_native(spark, small):
    plan = op1_chat_format(spark, small)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    df = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    assert chat.format_turns(df).count() == 0


def test_long_conversation_with_repeated_turns(spark):
    rows = [(1, i // 2, "user" if i % 2 else "assistant", f"t{i}") for i in range(500)] + [(1, 3, "user", "t7")]
    out = chat.format_turns(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).select(chat.read_back(F.col("formatted")).alias("t")).first().t
    assert [(r.role, r.text) for r in out] == [(r[2], r[3]) for r in sorted(rows, key=lambda r: (r[1], r[2], r[3]))]


def test_lookup_table():
    shards = [f"s{i}" for i in range(20)]
    table = sharding.lookup_table(shards, 1009)
    share = np.bincount(table, minlength=20)
    assert share.max() - share.min() <= 1
    # brute force: each shard's preference list walked in turns
    prefer = [[(sharding._number(s, "offset") + j * (sharding._number(s, "stride") % 1008 + 1)) % 1009 for j in range(1009)] for s in shards]
    want, at = [-1] * 1009, [0] * 20
    while -1 in want:
        for i in range(20):
            if -1 not in want:
                break
            while want[prefer[i][at[i]]] >= 0:
                at[i] += 1
            want[prefer[i][at[i]]] = i
    assert table.tolist() == want
    assert sharding.moved(shards, shards[:-1], 1009) < 0.15
    with pytest.raises(ValueError):
        sharding.lookup_table(shards, 1000)
    weighted = np.bincount(sharding.lookup_table(["a", "b"], 1009, [3, 1]))
    assert abs(weighted[0] / weighted[1] - 3) < 0.05


def test_placement_is_the_hash_of_the_key(spark):
    df = spark.createDataFrame([(1, "z"), (None, "z"), (1, "y")], "k long, shard string")
    got = sharding.place(df, "k", ["a", "b", "c"], slots=101).collect()
    table = sharding.lookup_table(["a", "b", "c"], 101)
    for r in got:
        slot = int(hashlib.md5(("" if r.k is None else str(r.k)).encode()).hexdigest()[:15], 16) % 101
        assert (r.slot, r.shard) == (slot, "abc"[table[slot]])
    assert len(got) == 3 and sharding.place(df.limit(0), "k", ["a"]).count() == 0


PAGES = [(1, "http://a/", "same"), (2, None, "same"), (3, "http://b/\nx", None), (4, "http://c/", ""), (5, "http://d/", "é" * 40000), (6, "http://e/", "\r\n\r\nWARC/1.1\r\n"), (6, "http://e/", "\r\n\r\nWARC/1.1\r\n"), (None, "http://f/", "same")]


def test_archives_round_trip(spark):
    pages = spark.createDataFrame([(*p, 0) for p in PAGES], "page_id long, url string, html string, sha1 int")
    index = warc.write_warc(pages, frame_bytes=200)
    got = warc.read_warc(index).collect()
    assert len(got) == len(PAGES) == index.count()
    last = {}
    for i, _, h in PAGES:
        last[h or ""] = max(last.get(h or "", -1), i or -1)
    html = {i: (h or "") for i, _, h in PAGES}
    for r in got:
        body = html[r.page_id].encode()
        assert r.payload_bytes == len(body) and r.payload_digest == base64.b32encode(hashlib.sha1(body).digest()).decode()
        to = last[html[r.page_id]]
        assert (r.record_type, r.refers_to) == (("revisit", to) if r.page_id is not None and r.page_id != to else ("response", None))
    names, referred = [], set()
    for r in index.collect():  # random access by the index
        head, payload = warc.read_record(r.bundle, r.frame_at, r.frame_bytes, r.offset)
        assert head["WARC-Record-ID"] == r.record_id
        names.append(r.record_id)
        referred |= {head["WARC-Refers-To"]} if "WARC-Refers-To" in head else set()
        assert payload == (html[r.page_id].encode() if head["WARC-Type"] == "response" else b"")
        assert sum(c for c, _ in warc.seek_table(r.bundle)[: r.frame]) == r.frame_at
    assert len(set(names)) == len(PAGES) and referred and referred <= set(names)  # also of null and repeated page_ids
    assert warc.read_warc(warc.write_warc(pages.limit(0))).count() == 0
    assert warc.read_warc(warc.write_warc(pages, min_bytes=5)).filter("record_type = 'revisit'").filter("payload_bytes < 5").count() == 0


def test_bundles_are_plain_zstandard(spark):
    import io

    import zstandard

    pages = spark.createDataFrame(PAGES[:2], "page_id long, url string, html string").coalesce(1)
    uri = warc.write_warc(pages).first().bundle
    with open(uri.removeprefix("file://"), "rb") as f:
        data = zstandard.ZstdDecompressor().stream_reader(io.BytesIO(f.read()), read_across_frames=True).read()
    assert [h["WARC-Type"] for h, *_ in warc.parse_records(data)].count("response") == 1


def brute_nearest(ids, x, every, k):
    out = {}
    for q in np.flatnonzero(ids % every == 0):
        s = (x * x[q]).sum(axis=1)
        own = ids == ids[q]
        order = [i for i in np.lexsort((ids, -np.round(s, 12))) if not own[i]]
        out[int(ids[q])] = [(int(ids[i]), s[i]) for i in order[:k]]
    return out


def test_exact_search_equals_brute_force(spark):
    rng = np.random.default_rng(3)
    x = rng.standard_normal((900, 12)).astype(np.float32).astype(float)
    x[100:300] = x[100]  # one very common vector
    ids = rng.permutation(900)
    df = spark.createDataFrame([(int(i), [float(v) for v in r]) for i, r in zip(ids, x)], "vec_id long, embedding array<float>")
    want = brute_nearest(ids, x, 20, 20)
    for shard_rows in (10**6, 250):
        got = {}
        for r in ann.nearest(df, relax=1.0, shard_rows=shard_rows).orderBy("query_id", "rank").collect():
            got.setdefault(r.query_id, []).append((r.vec_id, r.score))
        assert {q: [i for i, _ in v] for q, v in got.items()} == {q: [i for i, _ in v] for q, v in want.items()}
        assert all(abs(a[1] - b[1]) < 1e-9 for q in want for a, b in zip(got[q], want[q]))
    loose = ann.nearest(df, shard_rows=250).select("query_id", "vec_id").collect()
    hits = sum((r.vec_id in {i for i, _ in want[r.query_id]}) for r in loose)
    assert hits >= 0.9 * sum(map(len, want.values()))


def test_repeated_ids_take_one_place(spark):
    rows = [(1, [1.0, 0.1 * i]) for i in range(40)] + [(20, [1.0, 1.0])] + [(i, [0.5, 0.01 * i]) for i in range(2, 15)] + [(20, [0.9, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    best = {}
    for q in (r[1] for r in rows if r[0] == 20):
        for i, v in rows:
            if i != 20:
                best[i] = max(best.get(i, -9), q[0] * v[0] + q[1] * v[1])
    want = sorted(best.items(), key=lambda x: (-x[1], x[0]))[:10]
    for shard_rows in (10**6, 8):
        got = ann.nearest(df, k=10, relax=1.0, shard_rows=shard_rows).orderBy("rank").collect()
        assert [(r.vec_id, pytest.approx(r.score)) for r in got] == want and len(got) == 10


def test_shards_far_away_are_not_searched(spark):
    rng = np.random.default_rng(8)
    centres = rng.standard_normal((12, 16)) * 4
    x = np.concatenate([c + rng.standard_normal((150, 16)) * 0.2 for c in centres])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    ids = rng.permutation(len(x))
    df = spark.createDataFrame([(int(i), r.tolist()) for i, r in zip(ids, x)], "vec_id long, embedding array<double>")
    want, effort = brute_nearest(ids, x, 20, 20), {}
    got = {}
    for r in ann.nearest(df, relax=1.0, shard_rows=100, report=effort).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append(r.vec_id)
    assert got == {q: [i for i, _ in v] for q, v in want.items()}
    assert effort["pairs"] == 90 * 1800 and effort["looked"] < 0.4 * effort["pairs"]


def test_vectors_that_take_no_part(spark):
    rows = [(0, [1.0, 2.0]), (1, [2.0, 1.0]), (2, None), (3, [0.0, 0.0]), (4, [1.0, None]), (5, [float("nan"), 1.0]), (6, [float("inf"), 1.0]), (7, [1.0]), (None, [1.0, 1.0]), (20, []), (1, [2.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    assert [(r.query_id, r.rank, r.vec_id, r.score) for r in ann.nearest(df).collect()] == [(0, 1, 1, 4.0)]
    assert ann.nearest(df.limit(0)).count() == 0


@pytest.mark.parametrize(
    "url, host, path, rule",
    [
        (None, "", "", None), ("no scheme/x", "", "", None), ("http://ORG/", "org", "/", "org/"), ("http://a.Example.org/es/x?y=://z", "a.example.org", "/es/x", "example.org/es/"),
        ("https://example.org/en/12#f", "example.org", "/en/12", "example.org/en/1"), ("http://xcom/de/", "xcom", "/de/", None), ("http://com?x", "com", "", None), ("http://b.com/de/", "b.com", "/de/", "com/de/"), ("http://x.org", "x.org", "", None),
    ],
)
def test_rules(spark, url, host, path, rule):
    r = url_filter.judge_urls(spark.createDataFrame([(1, url, "x")], "page_id long, url string, host string"), URL_RULES).first()
    assert (r.host, r.path, r.rule) == (host, path, rule)
    assert r.verdict == ({"org/": "allow", "com/fr/": "allow"}.get(rule, "block") if rule else "allow")


def test_learnt_templates_block_by_purity(spark):
    rules = [("block", "bad.net", "/spam/1"), ("allow", "bad.net", "/ok/")]
    urls = [f"http://bad.net/spam/{1000 + i}" for i in range(40)] + [f"http://bad.net/spam/{2000 + i}" for i in range(5)] + [f"http://bad.net/ok/{i}" for i in range(60)] + ["http://bad.net/ok2/7", "http://new.net/spam/3"]
    got = {r.path: r.verdict for r in url_filter.judge_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), rules).collect()}
    assert got["/spam/2003"] == "block" and got["/ok/3"] == "allow" and got["/spam/3"] == "allow"
    assert url_filter.judge_urls(spark.createDataFrame([], "page_id long, url string"), rules).count() == 0


def brute_urls(urls, rules, block_at=0.5, z=1.96, weight=4.0):
    """Verdicts by a recursive tree in plain Python."""
    import math
    import re

    def parse(u):
        if u is None or "://" not in u:
            return "", ""
        rest = u.split("://", 1)[1]
        host = re.split("[/?#]", rest)[0]
        return host.lower() if host.isascii() else host, re.split("[?#]", rest[len(host) :])[0]

    def said(host, path):
        fit = [(len(h + p), v) for v, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        return max(fit)[1] if fit else None

    def parts(path):
        path = path.rstrip("/")
        out = []
        for x in path.split("/")[1:]:
            stem, dot, tail = x.partition(".")
            wild = lambda y: "*" if re.search("[0-9]", y) or re.fullmatch("[0-9a-fA-F]{12,}", y) else y
            out.append(wild(stem) + dot + tail)
        return tuple(out)

    rows = [(h, parts(p), said(h, p)) for h, p in map(parse, urls)]
    known = [s == "block" for _, _, s in rows if s]
    overall, answer = (sum(known) / len(known) if known else 0.0), {}

    def count(some):
        labels = [s == "block" for _, _, s in some if s]
        return len(labels), sum(labels)

    def visit(some, depth, purity):
        ends = [r for r in some if len(r[1]) == depth]
        answer.update({r[:2]: purity for r in ends})
        kids = {}
        for r in some:
            if len(r[1]) > depth:
                kids.setdefault(r[1][depth], []).append(r)
        total_l, total_b = (sum(x) for x in zip(*map(count, kids.values()))) if kids else (0, 0)
        groups = {}
        for name, rs in kids.items():
            n, b = count(rs)
            m, c = total_l - n, total_b - b
            p = total_b / total_l if total_l else 0
            differs = n and m and abs(b / n - c / m) > z * math.sqrt(max(p * (1 - p), 0.01) * (1 / n + 1 / m))
            groups.setdefault(name if len(kids) == 1 or differs else "*", []).extend(rs)
        for rs in groups.values():
            n, b = count(rs)
            visit(rs, depth + 1, (b + weight * purity) / (n + weight))

    for host in {r[0] for r in rows}:
        some = [r for r in rows if r[0] == host]
        n, b = count(some)
        visit(some, 0, (b + weight * overall) / (n + weight))
    return [s or ("block" if answer[h, p] >= block_at else "allow") for h, p, s in rows]


def test_tree_against_brute_force(spark):
    import random

    rnd = random.Random(3)
    rules = [("block", "a.net", "/u/ann/spam"), ("block", "a.net", "/u/bob/spam"), ("allow", "a.net", "/u/ann/ok"), ("allow", "b.org", "/"), ("block", "b.org", "/x/"), ("block", "c.com", "/en/1")]
    hosts, names = ["a.net", "www.b.org", "B.org", "c.com", "d.io"], ["ann", "bob", "eve", "ada", "x", "en", "spam", "ok", "p1", "deadbeefcafe", "q.html", "7.html", ""]
    urls = ["https://" + rnd.choice(hosts) + "/" * rnd.randrange(2) + "/".join(["u"] * rnd.randrange(2) + rnd.choices(names, k=rnd.randrange(4))) for _ in range(1500)] + [None, "x", "://", "a://b?c"]
    got = {r.page_id: r.verdict for r in url_filter.judge_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), rules).collect()}
    want = dict(enumerate(brute_urls(urls, rules)))
    assert got == want and 50 < sum(v == "block" for v in want.values()) < 1000


def test_names_become_wildcards_and_what_stands_below_is_learnt_for_all(spark):
    rules = [("block", "a.net", f"/u/n{c}/spam") for c in "abcdefgh"] + [("allow", "a.net", f"/u/n{c}/ok") for c in "abcdefgh"]
    urls = [f"http://a.net/u/n{c}{d}/{kind}" for c in "abcdefghijklmno" for d in ("", "x", "yy") for kind in ("spam", "ok")]
    got = url_filter.judge_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), rules).collect()
    assert {r.template for r in got} == {"/u/*/spam", "/u/*/ok"}
    assert all(r.verdict == ("block" if r.path.endswith("spam") else "allow") for r in got)
    deep = ["http://h.net/" + "/".join("abcdefghijklmnopqrstuvwxyz"), "http://h.net/" + "/".join("abcdefghijklmnopqrstuvwxyz") + "/2"]
    assert url_filter.judge_urls(spark.createDataFrame(list(enumerate(deep)), "page_id long, url string"), rules, max_depth=5).count() == 2
    plan = url_filter.judge_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), rules)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_queries_against_sql(spark, small, duck, name):
    from conftest import rows_of

    assert rows_of(queries()[name](spark, small)) == rows_of(duck.execute(oracle_sql()[name]).df())
