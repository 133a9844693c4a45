"""Near duplicates, archives, neighbours, reply trees, pipeline: brute force and edge cases."""

import base64
import hashlib
import math
import random
import re
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyarrow import fs

import corpus_pipeline
from itemspark.llm import ann, chat, near_dup, registry, warc

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SF = "/root/testdata/sf0.001"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute_components(rows, width, percent):
    sets = {}
    for i, t in rows:
        w = WORD.findall((t or "").translate(LOWER))
        sets[i] = {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            a, b = sets[i], sets[j]
            n = len(a & b)
            if a and b and 100 * n >= percent * (len(a) + len(b) - n):
                ri, rj = find(i), find(j)
                root[max(ri, rj)] = min(ri, rj)
    return {i: (len(sets[i]), find(i)) for i in sets}


def edited(rng, words, n, vocabulary):
    w = list(words)
    for _ in range(n):
        w[rng.randrange(len(w))] = rng.choice(vocabulary)
    return w


@pytest.mark.parametrize(("width", "percent"), [(3, 85), (5, 80)])
def test_near_duplicates(spark, width, percent):
    """A group of copies edited in many places, chains of drifting copies, exact copies, odd texts."""
    rng = random.Random(width)
    vocabulary = [f"w{k}" for k in range(4000)]
    base = [rng.choice(vocabulary) for _ in range(120)]
    few = vocabulary[:6]
    texts = [" ".join(edited(rng, base, rng.choice([0, 1, 2, 2, 3, 4, 6, 8]), vocabulary)) for _ in range(150)]
    texts += [" ".join(edited(rng, base, rng.choice([2, 3, 4]), few)) for _ in range(40)]
    chain = base
    for _ in range(25):
        chain = edited(rng, chain, 1, vocabulary)
        texts.append(" ".join(chain).upper())
    for _ in range(60):
        w = [rng.choice(vocabulary) for _ in range(rng.randint(1, 60))]
        texts += [" ".join(w), "  ".join(edited(rng, w, 1, vocabulary))]
    texts += texts[:9] + ["", None, "  ", "one", "ONE", "one two", "one  two"]
    order = list(range(len(texts)))
    rng.shuffle(order)
    rows = list(zip(order, texts, strict=True))
    df = spark.createDataFrame([(i, t, "c") for i, t in rows] + [(None, texts[0], "c"), (order[0], texts[0], "c")], "doc_id long, text string, component_id string")
    got = near_dup.near_duplicates(df, width=width, percent=percent).collect()
    want = brute_components(rows, width, percent)
    assert len(got) == len(rows) + 2 and len({v for _, v in want.values()}) < len(rows) - 100
    for r in got:
        if r["doc_id"] is None:
            assert r["component_id"] is None and r["kept"]
        else:
            assert (r["n_shingles"], r["component_id"]) == want[r["doc_id"]]
            assert r["kept"] == (r["doc_id"] == r["component_id"])
    if width == 5:
        kept = near_dup.keep_one(df, width=width, percent=percent)
        assert kept.columns == df.columns
        ids = [r["doc_id"] for r in kept.collect()]
        assert sorted(i for i in ids if i is not None) == sorted(i for i, (_, c) in want.items() if i == c) and len(ids) == len(set(ids))


def test_near_duplicates_of_nothing(spark):
    assert near_dup.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_repeated_ids_are_rows(spark):
    """Rows of one id with several texts are told apart, and no text is lost."""
    rng = random.Random(3)
    a, b, c = (" ".join(f"{x}{rng.randrange(900)}" for _ in range(60)) for x in "abc")
    rows = [(3, a, 1), (5, a, 2), (5, b, 3), (5, b, 3), (2, c, 4), (None, b, 5), (None, b, 5), (5, "", 6), (5, None, 7), (9, c + " more", 8)]
    df = spark.createDataFrame(rows, "doc_id long, text string, __doc int")
    got = sorted((r["doc_id"] or 0, r["n_shingles"], r["component_id"] or 0, r["kept"]) for r in near_dup.near_duplicates(df).collect())
    assert got == sorted([(3, 58, 3, True), (5, 58, 3, False), *[(5, 58, 5, True)] * 2, (2, 58, 2, True), *[(0, 58, 0, True)] * 2, *[(5, 0, 5, True)] * 2, (9, 59, 2, False)])
    df = df.withColumnRenamed("__doc", "kept")
    kept = sorted((r["doc_id"] or 0, r["text"] or "", r["kept"]) for r in near_dup.keep_one(df).collect())
    assert kept == sorted([(3, a, 1), (5, b, 3), (2, c, 4), (0, b, 5), (0, b, 5), (5, "", 6), (5, "", 7)])


def template_pages(n, seed, own=(50, 50)):
    rng = random.Random(seed)
    frame = [f"t{rng.randrange(100_000)}" for _ in range(400)]
    return [" ".join([*frame[:200], *(f"p{k}x{rng.randrange(10**9)}" for _ in range(rng.randint(*own))), *frame[200:]]) for k in range(n)]


@pytest.mark.parametrize("own", [(50, 50), (42, 60)])
def test_template_pages_make_no_pairs(spark, own, monkeypatch):
    """Pages of one template, no two alike enough: rows that meet grow with the pages, not their square."""
    met, plain = [], near_dup.meetings

    def counted(diffs, percent):
        out = plain(diffs, percent)
        keys = ["lead", "side", "item"]
        left, right = (df.groupBy(keys).count() for df in out)
        met.append(left.withColumnRenamed("count", "n").join(right, keys).selectExpr("coalesce(sum(n * count), 0) AS n").first()["n"])
        return out

    monkeypatch.setattr(near_dup, "meetings", counted)
    for n in (300, 2000) if own[0] == own[1] else (600,):
        df = spark.createDataFrame(list(enumerate(template_pages(n, 5, own))), "doc_id long, text string")
        out = near_dup.near_duplicates(df)
        assert out.filter("doc_id <> component_id").isEmpty()
        assert met.pop() <= 5 * n


def test_template_pages_with_links(spark):
    """Near copies of template pages are found among pages that are no links, as brute force does."""
    rng = random.Random(11)
    pages = [p.split() for p in template_pages(120, 6, (20, 60))]
    texts = [" ".join(p) for p in pages]
    texts += [" ".join(edited(rng, p, rng.randint(1, 12), ["new", "other"])) for p in pages[:60]]
    texts += [" ".join(p[: len(p) - rng.randint(0, 70)]) for p in pages[30:90]]
    rows = list(enumerate(texts))
    rng.shuffle(rows)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows, 3, 85)


def test_signature_limit():
    for percent in (80, 85):
        n = near_dup.bands_for(percent) * near_dup.ROWS
        k = near_dup.least_equal(percent, n)
        short = lambda k: sum(math.comb(n, i) * (percent / 100) ** i * (1 - percent / 100) ** (n - i) for i in range(k))
        assert short(k) <= 1e-9 < short(k + 1)


def test_components(spark):
    rng = random.Random(1)
    links = [(i, i + 1) for i in range(60)] + [(100, k) for k in range(101, 140)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(50)]
    root = {x: x for e in links for x in e}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    got = {r["node"]: r["root"] for r in near_dup.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {x: find(x) for e in links for x in e if e[0] != e[1]}


def test_minima_are_unbiased():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 1 << 63, 300).astype(np.uint64)
    value = np.concatenate([np.sort(x[:200]), np.sort(x[100:])])
    low = near_dup.minima(value, np.array([0, 200, 400]), 2000)
    assert abs((low[0] == low[1]).mean() - 1 / 3) < 0.04


def test_archives(spark):
    html = ["<p>a</p>", "", None, "é" * 700_000, "<p>a</p>", "x\r\n\r\nWARC/1.1\r\n", "", "<p>a</p>"]
    rows = [(i, f"http://h/{i}\r\n", h, 1) for i, h in enumerate(html)] + [(None, None, "<p>a</p>", 1), (0, "again", "<p>a</p>", 1)]
    manifest = warc.write(warc.plan_records(spark.createDataFrame(rows, "page_id long, url string, html string, digest int")))
    got = sorted((tuple(r) for r in warc.pages_of(warc.read(manifest, with_bytes=False)).collect()), key=str)

    def want(i, h):
        data = (h or "").encode()
        same = [j for j, x in enumerate(html) if (x or "") == (h or "")]
        last = max(same)
        revisit = i is not None and i < last
        return (i, len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "revisit" if revisit else "response", last if revisit else None)

    assert got == sorted((want(i, h) for i, _, h, _ in rows), key=str)
    chunks = warc.read(manifest, chunk=100_000).filter("url = 'http://h/3'").orderBy("chunk").collect()
    assert len(chunks) == 14 and max(len(c["bytes"]) for c in chunks) == 100_000
    assert b"".join(bytes(c["bytes"]) for c in chunks).decode() == html[3]
    assert [c["digest"] is not None for c in chunks] == [False] * 13 + [True]
    cells = warc.plan_records(spark.createDataFrame(rows, "page_id long, url string, html string, digest int"), chunk=100_000)
    assert cells.filter("page_id = 3").count() == 14 and max(len(r["bytes"] or b"") for r in cells.collect()) == 100_000
    with pytest.raises(Exception, match="chunk is missing"):
        warc.write(cells.filter("chunk <> 5"))
    with pytest.raises(Exception, match="chunks of a record are missing"):
        warc.pages_of(warc.read(warc.write(cells), chunk=100_000).filter("chunk <> 5")).collect()
    small = warc.plan_records(spark.createDataFrame(rows, "page_id long, url string, html string, digest int"), least=5)
    assert {r["page_id"] for r in small.filter("refers_to is not null").collect()} == {0, 4}
    none = warc.write(warc.plan_records(spark.createDataFrame([], "page_id long, url string, html string")))
    assert warc.pages_of(warc.read(none)).count() == 0


def test_broken_archive(tmp_path):
    out = fs.LocalFileSystem().open_output_stream(str(tmp_path / "a.warc.gz"), compression=None)
    writer = warc.ArchiveWriter(out)
    body = b"abc" * 1000
    writer.page(0, 1, "u", len(body), base64.b32encode(hashlib.sha1(body).digest()).decode(), None)
    with pytest.raises(ValueError, match="chunk is missing"):
        writer.feed(1, body, True)
    writer.feed(0, body[:1000], False)
    writer.feed(1, body[1000:], True)
    writer.page(1, 2, "u", 3, "not the digest", None)
    with pytest.raises(ValueError, match="add up"):
        writer.feed(0, b"abc", True)
    writer.member = None
    writer.close()
    data = (tmp_path / "a.warc.gz").read_bytes()
    assert zlib.decompress(data, 31).startswith(b"WARC/1.1\r\nWARC-Type: response")
    for part in (data[:-9], data[: len(data) // 2]):
        with pytest.raises(ValueError):
            list(warc.read_records(warc._Lines(warc._Inflated(pa.BufferReader(part)))))


def test_neighbours(spark):
    rng = np.random.default_rng(4)
    centre = rng.normal(size=(12, 16)) * 3
    x = centre[rng.integers(0, 12, 1500)] + rng.normal(size=(1500, 16)) * 0.4
    x[200:500] = x[100]
    rows = [(i, v.tolist(), "s") for i, v in enumerate(x)]
    rows += [(5000, None, "s"), (5020, [0.0] * 16, "s"), (5040, [float("nan")] * 16, "s"), (5060, [None, *[1.0] * 15], "s"), (5080, [1.0, 2.0], "s"), (None, x[0].tolist(), "s"), (20, x[20].tolist(), "s")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, score string")
    found = ann.search(df)
    got = {}
    for r in found.collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert sorted(got) == list(range(0, 1500, 20))
    ids, full = np.append(np.arange(1500), 20), np.vstack([x, x[20:21]])
    hits = 0
    for q, best in got.items():
        s = (full * x[q]).sum(1)
        s[ids == q] = -np.inf
        order = np.lexsort((ids, -s))[:20]
        best = sorted(best)
        assert [b[0] for b in best] == list(range(1, 21)) and all(abs(b[2] - float((x[b[1]] * x[q]).sum())) < 1e-9 for b in best)
        assert [(-b[2], b[1]) for b in best] == sorted((-b[2], b[1]) for b in best)
        hits += len({b[1] for b in best} & set(ids[order].tolist()))
    assert hits >= 0.9 * 20 * len(got)
    assert ann.recall(found, df) >= 0.9
    assert ann.search(df.limit(0)).count() == 0


def test_clustered_vectors_are_hardly_multiplied(spark):
    """On clustered vectors the chunks visited hold a small part of all pairs, and recall is kept."""
    rng = np.random.default_rng(12)
    x = rng.normal(size=(60, 32))[rng.integers(0, 60, 6000)] + rng.normal(size=(6000, 32)) * 0.1
    df = spark.createDataFrame([(i, v.astype(np.float32).tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    options = dict(tables=4, m=10, probes=150, width=2.4, seed=11, sure=0.9)
    index = ann.Index.build(df, "vec_id", "embedding", 20, options)
    visited = index.visits().agg({"n": "sum"}).first()[0]
    # four tables, each of which may bring a vector again
    assert visited < 0.15 * 300 * 6000 * 4
    found = ann.search(df)
    assert ann.recall(found, df) >= 0.95
    kth = found.filter("rank = 20").selectExpr("query_id", "score AS kth")
    scanned = index.scans(kth).agg({"n": "sum"}).first()[0] or 0
    print("visited share", visited / (4 * 300 * 6000), "scanned share", scanned / (300 * 6000))
    assert scanned < 0.3 * 300 * 6000


def test_crowded_cells_are_cut(spark, monkeypatch):
    """Thousands of equal vectors fill many chunks, and results stay exact."""
    monkeypatch.setattr(ann, "CHUNK", 100)
    x = np.random.default_rng(3).normal(size=(1500, 8))
    x[:1000] = x[0]
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    index = ann.Index.build(df, "vec_id", "embedding", 20, dict(tables=2, m=4, probes=20, width=2.4, seed=1, sure=0.9))
    sizes = [r["count"] for r in index.filed.groupBy("chunk").count().collect()]
    assert max(sizes) < 180 and sum(sizes) == 2 * 1500
    rows = ann.search(df, tables=2, m=4, probes=20).filter("query_id = 0").orderBy("rank").collect()
    own = float((x[0] * x[0]).sum())
    equal = [r["vec_id"] for r in rows if r["score"] == own]
    assert len(rows) == 20 and equal and equal == list(range(1, 1 + len(equal)))


@pytest.mark.parametrize("kind", ["one long", "one tiny", "spread"])
def test_neighbours_of_unequal_norms(spark, kind):
    """Vectors without structure: neither one long vector nor spread norms cost neighbours."""
    rng = np.random.default_rng(8)
    x = rng.normal(size=(2000, 32))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    if kind == "spread":
        x *= np.exp(rng.normal(size=(2000, 1)) * 1.5)
    else:
        x[7] *= 1e200 if kind == "one long" else 1e-200
    found = ann.search(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>"))
    got = {}
    for r in found.collect():
        got.setdefault(r["query_id"], []).append(r["vec_id"])
    assert sorted(got) == list(range(0, 2000, 20)) and all(len(v) == 20 for v in got.values())
    hits = 0
    for q, best in got.items():
        s = x @ x[q]
        s[q] = -np.inf
        hits += len(set(best) & set(np.argsort(-s, kind="stable")[:20].tolist()))
    assert hits >= 0.9 * 20 * len(got)


def test_probe_order():
    moves = ann.perturbations(4, 40)
    assert moves[0] == () and moves[1] == (0,) and len(set(moves)) == 40
    assert all(7 - r not in m for m in moves for r in m)


def test_templates():
    rng = random.Random(2)
    for _ in range(300):
        turns = [(rng.choice(["user", "assistant", "a|<\\"]), "".join(rng.choice("a<|\\>\nturnend😀") for _ in range(rng.randint(0, 30)))) for _ in range(rng.randint(0, 5))]
        turns = [(r, t + rng.choice(["", "<|end|>\n", "<|turn|>user\n", "\\", "<"])) for r, t in turns]
        text, spans = chat.format_turns(turns)
        assert chat.parse(text) == turns
        assert "".join(chat.unescape(text[s:e]) for s, e in spans) == "".join(t for r, t in turns if r == "assistant")


def test_reply_trees(spark):
    rng = random.Random(6)
    rows, up = [], {}
    for tree in range(4):
        for n in range(1, 60):
            up[tree, n] = rng.randint(max(1, n - 6), n - 1) if n > 1 and rng.random() < 0.95 else None
            rows.append((tree, n, up[tree, n], rng.random(), rng.choice(["user", "assistant"]), f"t{n}"))
    rows += [(9, 1, 2, 1.0, "user", "cycle"), (9, 2, 1, 1.0, "user", "cycle"), (9, 3, 2, 1.0, "user", "below"), (None, 1, None, 0.0, "user", None)]
    df = spark.createDataFrame(rows, "tree long, node long, parent long, score double, role string, text string")
    got = {}
    for r in chat.paths(df).collect():
        got.setdefault((r["tree"], r["leaf"]), []).append((r["depth"], r["node"], r["rank"]))
    score = {(t, n): s for t, n, _, s, _, _ in rows}
    leaves = [k for k in up if k not in {(t, p) for (t, _), p in up.items()}]
    want = {}
    for t, leaf in leaves:
        path, n = [], leaf
        while n is not None:
            path.append(n)
            n = up[t, n]
        want[t, leaf] = path[::-1]
    assert {k: [n for _, n, _ in sorted(v)] for k, v in got.items() if k[0] is not None} == want
    for t in range(4):
        mean = {leaf: -sum(score[t, n] for n in want[t, leaf]) / len(want[t, leaf]) for tt, leaf in leaves if tt == t}
        order = sorted(mean, key=lambda x: (round(mean[x], 12), x))
        assert [leaf for _, leaf in sorted((v[0][2], k[1]) for k, v in got.items() if k[0] == t)] == order
    one = chat.conversations(df, best=1).collect()
    assert len(one) == 5
    for r in one:
        if r["tree"] is not None:
            assert [t for _, t in chat.parse(r["formatted"])] == [f"t{n}" for n in want[r["tree"], r["leaf"]]]


def test_chat_of_odd_turns(spark):
    rows = [(1, 1, "user", "b"), (1, 1, "user", "a"), (1, 0, None, None), (None, 0, "assistant", "x"), (1, 1, "user", "a")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    out = {r["tree"]: chat.parse(r["formatted"]) for r in chat.conversations(chat.chain(df)).collect()}
    assert out == {1: [("", ""), ("user", "a"), ("user", "a"), ("user", "b")], None: [("assistant", "x")]}
    assert chat.conversations(chat.chain(df.limit(0))).count() == 0


@pytest.mark.parametrize("name", ["op6_warc_chunks", "op9_reply_trees"])
def test_sql(spark, name):
    con = duckdb.connect()
    for t in ("pages", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = con.execute(registry.oracle_sql()[name])
    columns = [c[0] for c in want.description]
    assert sorted(want.fetchall(), key=str) == sorted((tuple(r[c] for c in columns) for r in registry.queries()[name](spark, SF).collect()), key=str)


def test_pipeline(spark):
    """Every stage keeps the columns, and the last one packs exactly what is left."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = [docs]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, kept[-1], SF)
        assert out.columns == docs.columns, name
        kept.append(spark.createDataFrame(out.collect(), docs.schema))
    ids = [{r["doc_id"] for r in k.collect()} for k in kept]
    assert ids[1] < ids[0] and ids[3] < ids[2] and ids[4] == ids[3]
    components = brute_components([(r["doc_id"], r["text"]) for r in kept[2].collect()], 5, 80)
    assert ids[3] == {i for i, (_, c) in components.items() if i == c}
    packed = corpus_pipeline.pack(spark, kept[-1], SF).collect()
    assert {r["doc_id"] for r in packed} == ids[4]
    whole = {}
    for r in packed:
        whole[r["sequence_id"]] = whole.get(r["sequence_id"], 0) + r["length"]
    assert max(whole.values()) <= 4096
    none = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, SF).count() == 0
