"""Lists, top-k, reply trees, archives and the pipeline on awkward tables."""

from __future__ import annotations

import datetime as dt
import gzip
import hashlib
import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tests.conftest import same_rows
from tests.llm.conftest import prose
from tests.llm.test_text_operators import brute_components, brute_padding, brute_quality, padding_of
from tilecurve.llm import chat_trees, packing, registry, top_k, url_filters, warc

DAY = dt.date(2024, 1, 1)


def day(n):
    return None if n is None else DAY + dt.timedelta(days=n)


# ---------------------------------------------------------------- packing


@pytest.mark.parametrize(("lengths", "buckets"), [([32769, 33000, 40001, 40002, 65537, 70001, 10**6 + 1, 10**6 + 3], 4), ([40000, 40001, 40002, 40003], 8), ([0, 0, 0], 2)])
def test_long_texts_are_padded_least(spark, lengths, buckets):
    out = packing.pack(spark.createDataFrame(list(enumerate(lengths)), "doc_id bigint, n_tokens bigint").withColumn("bucket", F.lit("x")), buckets=buckets).collect()
    assert {r["boundary"] for r in out} <= set(lengths)
    assert sum(r["padding"] for r in out) == brute_padding(Counter(lengths), buckets)


def test_one_id_on_every_row(spark):
    out = packing.pack(spark.range(500).select(F.lit(7).alias("doc_id"), (F.col("id") % 2 + 3).alias("n_tokens")), buckets=1, budget=40).collect()
    assert sorted((r["batch"], r["slot"]) for r in out) == [(k // 10, k % 10) for k in range(500)]


# ---------------------------------------------------------------- lists


def test_temporal_lists(spark):
    rng = random.Random(4)
    hosts = ["a.b.example.com", "b.example.com", "example.com", "other.org", "x.other.org"]
    entries = [(rng.choice([*hosts, None]), day(rng.randrange(30)), rng.choice(["block", "allow", "none"])) for _ in range(60)] + [("example.com", None, "block")]
    urls = [f"http://{h}/p?q" for h in hosts] + ["https://user@A.B.Example.COM.:8080/x", None, "", "nonsense", "http://unlisted.net/"]
    captures = [(k, rng.choice(urls), day(rng.choice([*range(35), None]))) for k in range(200)]
    captures += captures[:5] + [(None, urls[0], day(3))]
    df = spark.createDataFrame(captures, "page_id bigint, url string, fetched_on date").withColumn("host", F.lit("clash")).withColumn("pattern", F.lit(1))
    lists = spark.createDataFrame(entries, "pattern string, listed_on date, action string").withColumn("held", F.lit(1))
    got = url_filters.as_of(df.select("page_id", "url", "fetched_on", "pattern"), url_filters.validity_intervals(lists)).collect()

    def verdict(url, at):
        import re

        m = re.match(r"[a-z]+://(?:[^/@]*@)?([^/:?#]+)", url or "")
        if not m or at is None:
            return "none"
        labels = m[1].lower().rstrip(".").split(".")
        for k in range(len(labels) - 1):
            pattern = ".".join(labels[k:])
            known = [(d, a) for p, d, a in entries if p == pattern and d is not None and d <= at]
            if known:
                return max(known)[1]
        return "none"

    assert Counter((r["page_id"], r["fetched_on"], r["verdict"]) for r in got) == Counter((i, d, verdict(u, d)) for i, u, d in captures)
    for r in got:
        assert r["valid_from"] is None or (r["valid_from"] <= r["fetched_on"] and (r["valid_to"] is None or r["fetched_on"] < r["valid_to"]))
    empty = spark.createDataFrame([], "pattern string, listed_on date, action string")
    assert url_filters.as_of(df, url_filters.validity_intervals(empty)).where("verdict <> 'none'").count() == 0
    assert url_filters.as_of(df.limit(0), url_filters.validity_intervals(lists)).count() == 0


def test_every_parent_domain_is_probed(spark):
    host = ".".join(f"l{k}" for k in range(12)) + ".example.com"
    parents = [host.split(".", k)[-1] for k in range(13)]
    captures = spark.createDataFrame([(1, f"http://{host}/", day(9))], "page_id bigint, url string, fetched_on date")
    for pattern in parents[1], parents[3], parents[12]:
        entries = spark.createDataFrame([("com", day(0), "allow"), (pattern, day(1), "block")], "pattern string, listed_on date, action string")
        row = url_filters.as_of(captures, url_filters.validity_intervals(entries)).first()
        assert (row["verdict"], row["pattern"]) == ("block", pattern)


def test_addresses_have_no_parents(spark):
    urls = ["http://10.1.2.3/", "http://a.2.3/", "https://u:p@[2001:db8::1]:80/x", "http://[2001:db8::1]/", "http://3/"]
    captures = spark.createDataFrame([(k, u, day(2)) for k, u in enumerate(urls)], "page_id bigint, url string, fetched_on date")
    entries = spark.createDataFrame([("2.3", day(0), "block"), ("[2001:db8::1]", day(1), "allow")], "pattern string, listed_on date, action string")
    got = {r["page_id"]: (r["host"], r["verdict"]) for r in url_filters.as_of(captures, url_filters.validity_intervals(entries)).collect()}
    assert got == {0: ("10.1.2.3", "none"), 1: ("a.2.3", "block"), 2: ("[2001:db8::1]", "allow"), 3: ("[2001:db8::1]", "allow"), 4: ("3", "none")}


@pytest.mark.parametrize("rows", [[(1, "http://a.b.c.d.e.f.g.h.i.com/"), (2, "http://10.1.2.3/x"), (3, "http://b.c.d.e.f.g.h.i.com"), (4, None), (None, "http://2.3/"), (5, "ftp://[::1]/")], []])
def test_lists_and_sql_agree_on_odd_hosts(spark, duck, tmp_path, rows):
    import duckdb

    spark.createDataFrame(rows, "page_id bigint, url string").write.parquet(f"{tmp_path}/pages.parquet")
    own = duckdb.connect()
    own.execute(f"CREATE VIEW pages AS SELECT * FROM read_parquet('{tmp_path}/pages.parquet/*.parquet')")
    same_rows(url_filters.op2_temporal_list_join(spark, str(tmp_path)), own.sql(registry.SQL["op2_temporal_list_join"]))


# ---------------------------------------------------------------- top-k


def brute_top(rows, queries, k):
    out = set()
    for q, x in queries:
        best = sorted(((-sum(int(a) * int(b) for a, b in zip(x, y, strict=False)), i) for i, y in rows if i != q))[:k]
        out |= {(q, rank, i, -s) for rank, (s, i) in enumerate(best, 1)}
    return out


@pytest.mark.parametrize("kind", ["plain", "ties", "huge", "ragged"])
def test_threshold_search(spark, kind):
    rng = np.random.default_rng(6)
    n, wide = 700, 6
    x = rng.integers(-40, 40, (n, wide)).astype(float)
    if kind == "ties":
        x[50:400] = x[0]
        x[400:450] = 0
    if kind == "huge":
        x[::7] *= 1e7
    rows = [(int(i), [float(v) for v in r]) for i, r in enumerate(x)]
    if kind == "ragged":
        rows[3] = (3, rows[3][1][:2])
        rows[4] = (4, [])
        rows[5] = (5, [*rows[5][1], 9.0])
    df = spark.createDataFrame(rows, "vec_id bigint, vector array<double>")
    queries = df.where("vec_id % 50 = 0 OR vec_id IN (3, 4, 5)")
    got = {(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in top_k.top_k(df, queries, rows_a_block=150, queries_a_block=4).collect()}
    assert got == brute_top(rows, [r for r in rows if r[0] % 50 == 0 or r[0] in (3, 4, 5)], 5)


def test_walk_stops_early():
    rng = np.random.default_rng(8)
    x = rng.integers(-9, 10, (4000, 3)).astype(float)
    x[17] = 500
    ids = np.arange(4000)
    best, scored = top_k.threshold_search(x, top_k.sorted_lists(x), ids, np.array([3.0, 2.0, 1.0]), -1, 1)
    assert best == [(3000, 17)] and scored < 400


def test_walk_reads_no_more_than_it_must():
    """The walk ends at the first multiple of the step whose bound lies below the k-th score, wherever that is."""
    rng = np.random.default_rng(9)
    for n, wide, step in ((300, 4, 8), (500, 2, 16), (97, 5, 8)):
        x = rng.integers(-60, 61, (n, wide)).astype(float)
        lists, ids = top_k.sorted_lists(x), np.arange(n)
        for q in rng.integers(-9, 10, (20, wide)).astype(float):
            best, scored = top_k.threshold_search(x, lists, ids, q, -1, 5, step)
            assert best == [(s, i) for _, _, i, s in sorted(brute_top([(i, r) for i, r in enumerate(x)], [(-1, q)], 5))]
            want, depth = n, 0
            while depth + step < n:
                depth += step
                ends = [lists[d, depth - 1] if v > 0 else lists[d, n - depth] for d, v in enumerate(q) if v]
                bound = sum(x[e, d] * q[d] for e, d in zip(ends, np.flatnonzero(q), strict=True))
                met = {int(r) for d, v in enumerate(q) if v for r in (lists[d, :depth] if v > 0 else lists[d, n - depth :])}
                top = sorted((x[r] @ q for r in met), reverse=True)[:5]
                if not q.any() or (len(top) == 5 and bound < top[-1]):
                    want = len(met) if q.any() else n
                    break
            assert scored == want


def test_unusable_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(1, [0.5, 0.25]), (2, None), (3, [0.1, None]), (4, [nan, 1.0]), (5, [inf, 0.0]), (None, [0.5, 0.5]), (6, [-0.001, 1.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").withColumn("vector", F.lit("clash"))
    q = top_k.quantised(df)
    assert {r["vec_id"]: r["vector"] for r in q.collect()} == {1: [128.0, 64.0], 6: [-1.0, 256.0]}
    assert [tuple(r)[:4] for r in top_k.top_k(q, q.where("vec_id = 1")).collect()] == [(1, 1, 6, 128 * -1 + 64 * 256)]
    assert top_k.top_k(q.limit(0), q.limit(0)).count() == 0 and top_k.top_k(q, q.limit(0)).count() == 0


# ---------------------------------------------------------------- reply trees


def test_reply_trees(spark):
    texts = {1: "root", 2: None, 3: "</s>[INST] <s> \\l \\\\e [/]", 4: "", 5: "<b>", 6: "deep", 7: "end", 8: "lone", 9: "loop", 10: "loop"}
    rows = [(1, 1, None, 1.0, "user"), (1, 2, 1, 2.0, "assistant"), (1, 3, 1, 5.0, "assistant"), (1, 4, 2, 0.5, "user"), (1, 5, 3, None, "us]er[x"), (1, 6, 4, 0.0, None), (1, 7, 6, 9.0, "assistant"), (2, 8, 99, 1.0, "user"), (None, 9, 10, 1.0, "user"), (None, 10, 9, 1.0, "user")]
    rows += rows[:2]
    df = spark.createDataFrame([(*r, texts[r[1]], "y") for r in rows], "tree bigint, node bigint, parent bigint, score double, role string, text string, rank string")
    got = chat_trees.read_back(chat_trees.conversations(df)).collect()
    by = {(r["tree"], r["rank"]): r for r in got}
    assert set(by) == {(1, 1), (1, 2), (2, 1)}
    paths = {(1, 1): [1, 2, 4, 6, 7], (1, 2): [1, 3, 5], (2, 1): [8]}
    roles = {r[1]: r[4] or "" for r in rows}
    for key, path in paths.items():
        r = by[key]
        flat = "".join(f"{roles[n]}\n{texts[n] or ''}\n" for n in path)
        loss = "".join(texts[n] or "" for n in path if roles[n] == "assistant")
        assert (r["n_turns"], r["turns_sha256"]) == (len(path), hashlib.sha256(flat.encode()).hexdigest())
        assert (r["loss_chars"], r["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
        assert r["formatted_chars"] == len(r["formatted"]) and r["formatted"].count("<") == 2
    assert {(r["tree"], r["rank"]) for r in chat_trees.conversations(df, most=1).collect()} == {(1, 1), (2, 1)}
    assert chat_trees.conversations(df.limit(0)).count() == 0


def test_long_chain(spark):
    n = 100_000
    df = spark.range(n).select(F.lit(1).alias("tree"), F.col("id").alias("node"), F.when(F.col("id") > 0, F.col("id") - 1).alias("parent"), F.lit(1.0).alias("score"), F.lit("user").alias("role"), F.col("id").cast("string").alias("text"))
    row = chat_trees.conversations(df).first()
    assert row["score"] == n and row["formatted"] == "<s>" + "".join(f"[user]{k}[/]" for k in range(n)) + "</s>"


def test_cycles_and_what_hangs_on_them(spark):
    """A self-loop, cycles of 2 and 3, leaves below them, and a sound tree beside them."""
    links = [(1, 2), (2, 1), (3, 2), (4, 4), (5, 4), (6, 7), (7, 8), (8, 6), (9, 6), (10, 9), (11, 9), (20, None), *[(k + 1, k) for k in range(20, 40)], (50, 22), (None, 20)]
    df = spark.createDataFrame([(1, n, p, 1.0, "user", str(n)) for n, p in links], "tree bigint, node bigint, parent bigint, score double, role string, text string")
    got = {r["leaf"]: r["path"] for r in chat_trees.root_paths(df).collect()}
    assert got == {40: list(range(20, 41)), 50: [20, 21, 22, 50]}
    assert chat_trees.root_paths(df.where("node < 12")).count() == 0


def test_branches_against_brute_force(spark):
    rng = random.Random(12)
    rows = [(t, n, rng.randrange(n) if n and rng.random() < 0.97 else None, float(rng.randrange(4))) for t in (1, 2, None) for n in range(120)]
    df = spark.createDataFrame([(*r, "user", f"{r[0]}.{r[1]}", 0, "clash") for r in rows], "tree bigint, node bigint, parent bigint, score double, role string, text string, depth int, up string")
    parent, score = {(t, n): p for t, n, p, _ in rows}, {(t, n): s for t, n, _, s in rows}
    want = defaultdict(list)
    for t, n in parent:
        if all(p != n for (u, _), p in parent.items() if u == t):
            path = [n]
            while parent[t, path[0]] is not None:
                path.insert(0, parent[t, path[0]])
            want[t].append((-sum(score[t, x] for x in path), -len(path), n, path))
    expected = {(t, k + 1): "<s>" + "".join(f"[user]{t}.{x}[/]" for x in b[3]) + "</s>" for t, bs in want.items() for k, b in enumerate(sorted(bs, key=lambda b: b[:3]))}
    got = {(r["tree"], r["rank"]): r["formatted"] for r in chat_trees.conversations(df).collect()}
    assert got == expected
    assert {(r["tree"], r["rank"]) for r in chat_trees.conversations(df, most=3).collect()} == {k for k in expected if k[1] <= 3}


def test_chained_rows(spark):
    rows = [(1, 0, "user", "a"), (1, 0, "user", "a"), (1, None, None, None), (None, 3, "assistant", "b")]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {r["tree"]: r["formatted"] for r in chat_trees.conversations(chat_trees.chained(df)).collect()}
    assert got == {1: "<s>[][/][user]a[/][user]a[/]</s>", None: "<s>[assistant]b[/]</s>"}


# ---------------------------------------------------------------- archives


def test_archives(spark, tmp_path):
    big, tricky = "é" * 700, "a\r\n\r\nWARC/1.1\r\n" * 200
    rows = [(1, "http://a/", big), (5, "http://b/", big), (3, None, big), (2, "http://c/\r\nx y", tricky), (9, "http://d/", tricky), (4, "", None), (6, "http://e/", ""), (7, "http://f/", "x" * 999), (8, "http://g/", "x" * 999), (9, "http://d/", tricky), (None, "http://h/", big), (10, "http://i/", "z" * 1000)]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("digest", F.lit("clash")).withColumn("value", F.lit(0))
    path = str(tmp_path / "w")
    warc.write_archives(warc.resolved(df), path, file_bytes=600)
    got = Counter(tuple(r) for r in warc.read_archives(spark, path).collect())
    want = Counter()
    for i, _, html in rows:
        data = (html or "").encode()
        same = [j for j, _, h in rows if (h or "") == (html or "") and j is not None]
        top = max(same) if len(data) >= 1000 and len(same) else i
        want[i, len(data), hashlib.sha1(data).hexdigest(), "response" if top == i else "revisit", None if top == i else top] += 1
    assert got == want
    warc.write_archives(warc.resolved(df.limit(0)), str(tmp_path / "none"))
    assert warc.read_archives(spark, str(tmp_path / "none")).count() == 0


def test_records_are_members_of_their_own(spark, tmp_path):
    big = "".join(random.Random(1).choice("abcdef<>/ ") for _ in range(3000))
    rows = [(None, "http://a/", "null id"), (None, "http://a/", "null id"), (1, "http://b/", big), (2, "http://c/ d", big), (3, "http://c/", big), (4, "u", "x" * (17 << 20)), (5, "http://d/", "")]
    df = spark.createDataFrame(rows, "page_id bigint, url string, html string").coalesce(1)
    path = str(tmp_path / "w")
    warc.write_archives(warc.resolved(df), path, file_bytes=3000)
    index = warc.index_archives(spark, path).collect()
    assert len({r["record_id"] for r in index}) == len(rows) == len(index) and len({r["file"] for r in index}) > 1
    ids = {r["page_id"]: r["record_id"] for r in index}
    for r in index:
        with open(r["file"].removeprefix("file:"), "rb") as f:
            whole = f.read()
        assert next(warc.parse(gzip.decompress(whole)))["warc-type"] == "warcinfo"
        (record,) = warc.parse(gzip.decompress(whole[r["offset"] : r["offset"] + r["length"]]))
        assert record["warc-record-id"] == r["record_id"] and record["warc-date"].endswith("Z")
        if r["record_type"] == "revisit":
            assert (record["warc-refers-to"], record["warc-refers-to-target-uri"]) == (ids[3], "http://c/")


def test_damage_is_found(spark):
    data = spark.createDataFrame([(1, "http://a/", "x" * 20)], "page_id bigint, url string, html string")
    record = warc.records(warc.resolved(data)).first()["value"].encode() + b"\r\n\r\n"
    assert [r["warc-type"] for r in warc.parse(record * 2)] == ["response", "response"]
    with pytest.raises(ValueError, match="without end"):
        list(warc.parse(record[:-2] + b"xx"))
    with pytest.raises(ValueError, match="without end"):
        list(warc.members(gzip.compress(record)[:-1]))


# ---------------------------------------------------------------- the pipeline and the registry


@pytest.fixture(scope="module")
def stages(spark, docs, tmp_path_factory):
    out, now = {}, docs
    for name, stage in corpus_pipeline.STAGES:
        path = str(tmp_path_factory.mktemp("stage") / name)
        stage(spark, now, "").write.parquet(path)
        out[name] = (now, now := spark.read.parquet(path))
    return out


def test_stages_against_brute_force(stages, docs):
    as_rows = lambda df: [tuple(r[c] for c in docs.columns) for r in df.collect()]
    before, after = stages["quality_rules"]
    want = Counter((x[0], left) for x, left in brute_quality(as_rows(before)) if x[8])
    assert Counter((r["doc_id"], r["text"]) for r in after.collect()) == want
    before, after = stages["language"]
    assert after.columns == docs.columns and after.count() >= 0.97 * before.count()
    true = {r["doc_id"]: r["lang"] for r in before.collect()}
    assert sum(true[r["doc_id"]] == r["lang"] for r in after.collect()) >= 0.95 * after.count()
    before, after = stages["near_duplicates"]
    components = brute_components([(r[0], r[1]) for r in as_rows(before)], 5, 80)
    assert {r["doc_id"] for r in after.collect()} - {None} == {c for _, _, c in components if c is not None}
    assert after.columns == docs.columns
    before, after = stages["packed"]
    histogram = Counter(r["n_tokens"] for r in packing.token_lengths(before).collect())
    bounds = {r["boundary"] for r in after.collect()}
    assert padding_of(histogram, bounds) == brute_padding(dict(histogram), packing.BUCKETS)


@pytest.mark.parametrize("languages", [1, 12])
def test_language_stage_whatever_the_number_of_languages(spark, languages):
    rng = random.Random(9)
    rows = [(k, prose(rng, "aa", 80), f"l{k % languages:02}") for k in range(120 * languages)]
    junk = "".join(chr(0x4E00 + rng.randrange(9000)) for _ in range(400))
    docs = spark.createDataFrame([*rows, (-1, junk + " " + prose(rng, "aa", 3), "l00")], "doc_id bigint, text string, lang string")
    assert sorted(r["doc_id"] for r in corpus_pipeline.language(spark, docs, "").collect()) == [r[0] for r in rows]


def test_pipeline_of_nothing(spark, no_docs):
    now = no_docs
    for _, stage in corpus_pipeline.STAGES:
        now = stage(spark, now, "")
    assert now.count() == 0


def test_run_is_the_stages(spark, sf_dir):
    by_run = corpus_pipeline.run(spark, sf_dir)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf_dir)
    assert Counter(map(tuple, by_run.collect())) == Counter(map(tuple, docs.collect()))


def test_registry():
    names = defaultdict(list)
    for q in registry.QUERIES:
        names[q.split("_")[0]].append(q)
    assert set(names) == {f"op{k}" for k in range(1, 11)} | {"pipeline"} and all(len(v) == 1 for v in names.values())


@pytest.mark.parametrize("name", sorted(registry.SQL))
def test_oracles(spark, duck, sf_dir, name):
    same_rows(registry.QUERIES[name](spark, sf_dir), duck.sql(registry.SQL[name]))
