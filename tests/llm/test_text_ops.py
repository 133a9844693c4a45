"""Quality rules, packing, tokenizer, id files, language, personal data: brute force and edge cases."""

import hashlib
import io
import lzma
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from py4j.protocol import Py4JJavaError
from pyspark.sql import functions as F

from itemspark.llm import bpe, idcoder, langid, packing, pii, quality, registry, textbuf, tokenfile, tokens

SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, kept boolean, n_words string, spans string"
ODD = ["", None, " \n\t", "a", "é😀 ü", "<|endoftext|> x <|startoftext|>", "Σίσυφος İ ſ \x1c \x85 日本 ١٢ don't 'S ''ll", "x" * 5000, "a b c d e f g h " * 3, "the\nthe\n\nthe\n  \n", "A" * 30 + " !!! %%% ###"]


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(7)
    alphabet = "abcde thin ro'\n s.,!?1é<|#"
    return ODD + ["".join(rng.choice(alphabet) for _ in range(rng.randint(1, 200))) for _ in range(150)]


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(i, t, "en", True, "x", "y") for i, t in enumerate(texts)]
    rows += [rows[3], (None, "null id", None, None, None, None)]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


def rule_counts(t):
    w = WORD.findall(t or "")
    at = {}
    for k in range(len(w) - 7):
        at.setdefault(tuple(w[k : k + 8]), []).append(k)
    cover = {x for v in at.values() if len(v) > 1 for k in v for x in range(k, k + 8)}
    seen, twice = set(), 0
    for line in (t or "").split("\n"):
        twice += line in seen and bool(WORD.search(line))
        seen.add(line)
    return [len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t or ""), twice, len(cover)]


def test_rule_statistics(texts):
    counts, feats = quality.statistics(pa.array(texts))
    assert counts.tolist() == [rule_counts(t) for t in texts]
    assert np.isfinite(feats).all()
    # slices cover all rows once, in order
    parts = list(textbuf.slices(pa.array(texts), 50))
    assert [i for lo, hi in parts for i in range(lo, hi)] == list(range(len(texts)))


def test_isolation_forest():
    rng = np.random.default_rng(0)
    x = np.concatenate([rng.normal(0, 1, (500, 3)), rng.normal(8, 1, (12, 3))])
    good = np.arange(512) < 500
    forest = quality.IsolationForest.fit(x)
    score = forest.score(x)
    assert score[~good].min() > np.quantile(score[good], 0.99)
    forest.calibrate(score, good, 0.01)
    assert (score[~good] >= forest.threshold).all() and (score[good] >= forest.threshold).mean() <= 0.01
    # path lengths by walking each tree alone
    for row in x[::100]:
        total = 0.0
        for f, c, p in zip(forest.feature, forest.cut, forest.path, strict=True):
            at = 0
            while f[at] >= 0:
                at = 2 * at + 1 + (row[f[at]] >= c[at])
            total += p[at]
        assert abs(forest.score(row[None])[0] - 2 ** (-total / 100 / forest.norm)) < 1e-12
    forest.calibrate(score[:0], good[:0])
    assert forest.threshold > 1.0


def test_quality_query(spark, docs, nothing, texts):
    labels = spark.createDataFrame([(5, 1, 0), (5, 1, 0), (None, 0, 0), (10, 0, None)], "doc_id long, quality int, toxic int")
    forest = quality.fit_rules(docs, labels)
    rows = quality.judge(docs.select("doc_id", "text"), forest).collect()
    assert len(rows) == len(texts) + 2
    for r in rows:
        if r["doc_id"] is not None:
            c = rule_counts(texts[r["doc_id"]])
            assert [r[n] for n in quality.COUNTS] == c
            assert r["base_failed"] == (c[0] < 20 or 100 * c[4] > 30 * c[0])
            assert not (r["kept"] and r["base_failed"])
    assert quality.keep_good(docs, labels).columns == docs.columns
    assert quality.keep_good(nothing, labels).count() == 0


def brute_statistics(t):
    n_words, word_chars, n_symbols, dup_lines, repeat = rule_counts(t)
    c, w, lines = max(1, len(t or "")), max(1, n_words), (t or "").count("\n") + 1
    return [n_symbols / c, len(re.findall("[A-Z]", t or "")) / c, sum(x in "!?" for x in t or "") / c, word_chars / w, dup_lines / lines, repeat / w]


def test_kept_equals_brute_force(spark):
    """Every verdict of the query, from trees walked one by one and a threshold found by trying all."""
    docs, labels = (spark.read.parquet(f"{SF}/{n}.parquet") for n in ("documents", "labels"))
    got = {r["doc_id"]: r for r in registry.op1_isolation_rules(spark, SF).collect()}
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    stats = {i: brute_statistics(t) for i, t in texts.items()}
    forests = quality.fit_rules(docs, labels).forests
    good = {r["doc_id"]: r["quality"] == 1 for r in labels.collect() if r["doc_id"] in texts and not got[r["doc_id"]]["base_failed"]}
    over = {i: False for i in texts}
    for name, columns in quality.FAMILIES.items():
        forest, at = forests[name], [quality.FEATURES.index(c) for c in columns]

        def path(x, t):
            node = 0
            while forest.feature[t][node] >= 0:
                node = 2 * node + 1 + (x[at[forest.feature[t][node]]] >= forest.cut[t][node])
            return forest.path[t][node]

        score = {i: 2 ** (-sum(path(x, t) for t in range(len(forest.path))) / len(forest.path) / forest.norm) for i, x in stats.items()}
        n_good, n_bad = sum(good.values()), len(good) - sum(good.values())
        best, limit = 0, 1.5
        for s in sorted({score[i] for i in good}, reverse=True):
            lost = sum(score[i] >= s and g for i, g in good.items()) / n_good
            caught = sum(score[i] >= s and not g for i, g in good.items()) / n_bad
            if lost <= 0.002 and caught - lost > best + 1e-12:
                best, limit = caught - lost, s
        over = {i: over[i] or score[i] >= limit - 1e-12 for i in texts}
        assert forest.threshold <= limit + 1e-9
    # a threshold lies between two labelled scores, so unlabelled texts may fall between them, too
    for i in good:
        assert got[i]["kept"] == (not over[i])
    for i, r in got.items():
        assert not (r["kept"] and r["base_failed"])
        if r["kept"]:
            assert not over[i]


def test_training_sample_is_bounded(spark):
    """Null ids and one hot id are drawn row by row; an id with both labels is left out."""
    text = F.concat_ws(" ", F.lit("word " * 25), F.col("id").cast("string"))
    docs = spark.range(30_000).select(F.when(F.col("id") % 3 == 0, None).when(F.col("id") % 3 == 1, 7).otherwise(F.col("id")).alias("doc_id"), text.alias("text"))
    labels = spark.createDataFrame([(7, 1, 0), (7, 0, 0), (2, 1, 0)], "doc_id long, quality int, toxic int")
    seen = []
    fit = quality.RuleForests.fit
    quality.RuleForests.fit = lambda x, *a: seen.append(len(x)) or fit(x, *a)
    try:
        quality.fit_rules(docs, labels, trees=10, subsample=100)
    finally:
        quality.RuleForests.fit = fit
    assert 800 <= seen[0] <= 1200


def test_all_labels_and_rows_count(spark):
    """Thresholds come from every labelled id and leaf sizes from every row: nothing is bounded but the drawn splits."""
    n = 15_000
    rng = random.Random(3)
    # bad ones only beyond the first 12,000 in the order of a hash
    late = {r["id"] for r in spark.range(n).orderBy(F.xxhash64("id"), "id").tail(n - 12_000)}
    bad = [i in late and rng.random() < 0.3 for i in range(n)]
    texts = ["".join(rng.choice("A!#") if rng.random() < rng.random() * (0.3 if b else 0.15) else "x" for _ in range(20)) + " " + " ".join(map(str, range(20))) for b in bad]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(not b), 0) for i, b in enumerate(bad)], "doc_id long, quality int, toxic int")
    forests = quality.fit_rules(docs, labels, trees=10, subsample=256)
    feats = quality.statistics(pa.array(texts))[1]
    for name, forest in forests.forests.items():
        x = quality.RuleForests.of(name, feats)
        found = forest.threshold
        forest.calibrate(forest.score(x), ~np.array(bad), 0.002)
        assert found == pytest.approx(forest.threshold, abs=1e-12)
        sizes = [Counter(at.tolist()) for at in forest.leaves(x)]
        assert all(sum(s.values()) == n for s in sizes)
        for path, s in zip(forest.path, sizes, strict=True):
            for leaf, size in s.items():
                assert path[leaf] == pytest.approx(math.floor(math.log2(leaf + 1)) + quality._mean_path(size))
        assert forest.norm == pytest.approx(quality._mean_path(n))
    assert forests.forests["characters"].threshold < 1


def test_encoder_equals_library(texts):
    want = [e.ids for e in tokens.library().encode_batch([t or "" for t in texts], add_special_tokens=False)]
    merges = bpe.Merges()
    for cache in (tokens.WordCache(tokens.library_encoder(), most=40), tokens.WordCache(merges.encode, most=40)):
        for lo, hi in tokens.batches_of(texts, 900):
            flat, offs = cache(texts[lo:hi])
            assert [flat[s:e].tolist() for s, e in zip(offs[:-1], offs[1:])] == want[lo:hi]
    tok = tokens.library()
    assert all(merges.decode(w) == tok.decode(w, skip_special_tokens=False) for w in want)
    long = "thequickbrown" * 40
    assert merges.exact(long) == merges.merge(merges._atoms(long + bpe.END)) == tok.encode(long, add_special_tokens=False).ids


def test_known_chunks_are_numbers():
    """Chunks of up to 16 bytes are found without a Python string, whatever their slots; longer ones by it."""
    rng = random.Random(1)
    keys = list({"".join(rng.choice("ab,é") for _ in range(rng.randint(1, 20))) for _ in range(60_000)})
    keys += ["x" * n for n in range(1, 40)] + ["12345678" + "y" * n for n in range(10)]
    store = tokens.WordCache(tokens.library_encoder()).chunks
    for lo in range(0, len(keys), 25_000):
        part = keys[lo : lo + 25_000]
        assert (store.find(pa.array(part, pa.large_string())) == -1).all()
        store.add(part, np.arange(lo, lo + len(part)).astype(np.uint16), np.ones(len(part), np.int64))
    assert store.find(pa.array(keys, pa.large_string())).tolist() == list(range(len(keys)))
    assert sorted(store.at) == sorted(k for k in keys if len(k.encode()) > 16)
    store.uses[5::3] += 2
    kept = store.without_rare(1 << 20)
    assert kept.find(pa.array(keys[5::3], pa.large_string())).tolist() == list(range(len(kept)))
    assert (kept.find(pa.array(keys[6::3], pa.large_string())) == -1).all()
    assert kept.ids[: len(kept)].tolist() == store.ids[5 : len(keys) : 3].tolist()


def test_words_are_encoded_together():
    """One call of the library for all new words; each word's ids are those it has alone."""
    encode, tok = tokens.library_encoder(), tokens.library()
    words = ["the", "'s", "''", "</", ">", "w", "é", "€…", "straße", "7", "x" * 5000, "\xa9\xae", "thequickbrown"]
    flat, size = encode(words)
    assert [w.tolist() for w in np.split(flat, np.cumsum(size)[:-1])] == [tok.encode(w, add_special_tokens=False).ids for w in words]
    assert encode(["the", *tokens.SPECIAL]) == [flat[: size[0]].tolist(), *([i] for i in tokens.SPECIAL.values())]
    assert encode(["the", tokens.WHOLE + "The 漢字"])[1] == tok.encode("The 漢字", add_special_tokens=False).ids


def test_border_test_is_exact():
    """apart() for token pairs is what merging their joined text says."""
    merges, rng = bpe.Merges(), random.Random(3)
    inner, final = list(merges.inner.items()), list(merges.final.items())
    pairs = [(rng.choice(inner), rng.choice(inner + final)) for _ in range(3000)]
    pairs += [((t, i), (u, j)) for t, i in inner[500:520] for u, j in inner[500:520]]
    got = merges.apart(np.array([a[1] for a, _ in pairs]), np.array([b[1] for _, b in pairs]))
    for ok, ((t, i), (u, j)) in zip(got.tolist(), pairs, strict=True):
        atoms = merges._atoms(t) + merges._atoms(merges.text[j])
        assert ok == (merges.merge(atoms) == [i, j])


def test_bpe_query(docs, nothing, texts):
    rows = bpe.digests(docs).collect()
    want = {i: e.ids for i, e in enumerate(tokens.library().encode_batch([t or "" for t in texts], add_special_tokens=False))}
    for r in rows:
        if r["doc_id"] is not None:
            ids = want[r["doc_id"]]
            assert r["n_tokens"] == len(ids)
            assert r["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
            assert r["decoded_sha256"] == hashlib.sha256(tokens.library().decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert len(rows) == len(texts) + 2 and bpe.digests(nothing).count() == 0
    both = bpe.decode(bpe.encode(docs.select("doc_id", "text")).select("doc_id", "ids"))
    assert both.filter("doc_id = 3").first()["decoded"] == "a</w>"


def test_coder_round_trip(spark):
    rng = np.random.default_rng(1)
    encode, decode = idcoder.coder(spark, "Encode"), idcoder.coder(spark, "Decode")
    zipf = np.minimum(rng.zipf(1.3, 40_000), 49407)
    for ids in (zipf, np.zeros(50), rng.integers(0, 65536, 70_000), np.tile(np.arange(10), 4000), np.full(1, 65535), np.zeros(0), 2 ** np.arange(16).repeat(2 ** np.arange(16))):
        raw = ids.astype("<u2").tobytes()
        assert bytes(decode.call(bytes(encode.call(raw)))) == raw
    assert len(bytes(encode.call(np.tile(np.arange(10), 400).astype("<u2").tobytes()))) < 400


def test_blocks_are_checked_and_reset(spark):
    ids = np.tile(np.random.default_rng(2).integers(0, 3000, 16384), 2)
    decode = idcoder.coder(spark, "Decode")
    data = bytes(idcoder.coder(spark, "Encode").call(ids.astype("<u2").tobytes()))
    tree = int.from_bytes(data[12:16], "little")
    sizes = np.frombuffer(data, "<u4", 6, 20 + tree)
    # equal blocks under one tree are equal bytes, whatever came before
    assert sizes[0] == sizes[3] and sizes[1] == sizes[4]
    for at in (25, len(data) - 40):
        with pytest.raises(Py4JJavaError, match="checksum differs"):
            decode.call(data[:at] + bytes([data[at] ^ 1]) + data[at + 1 :])


def test_coder_beats_single_orders(spark, sf=SF):
    """Blocks of 4,096 ids of the given texts: below an adaptive order-0 model, deflate and lzma."""
    rows = spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").select("text").collect()
    ids = tokens.library_cache()([r["text"] for r in rows])[0]
    blocks = [ids[i : i + 4096] for i in range(0, len(ids), 4096)]
    coder = idcoder.coder(spark, "Encode")
    coder.setBlock(4096)
    mixed = sum(len(bytes(coder.call(ids[i : i + idcoder.GROUP].astype("<u2").tobytes()))) for i in range(0, len(ids), idcoder.GROUP))

    def order0(block) -> float:
        seen, bits = {}, 0.0
        for n, x in enumerate(block.tolist()):
            bits -= math.log2(seen[x] / (n + len(seen) + 1)) if x in seen else math.log2((len(seen) + 1) / (n + len(seen) + 1) / 49408)
            seen[x] = seen.get(x, 0) + 1
        return bits / 8

    raw = [b.astype("<u2").tobytes() for b in blocks]
    assert mixed < sum(map(order0, blocks))
    assert mixed < sum(len(zlib.compress(b, 9)) for b in raw)
    assert mixed < sum(len(lzma.compress(b, format=lzma.FORMAT_RAW, filters=[{"id": lzma.FILTER_LZMA2, "preset": 9}])) for b in raw)
    assert 8 * mixed / len(ids) < 8.0


def test_file_checksums():
    rng = np.random.default_rng(2)
    out = io.BytesIO()
    out.close = lambda: None
    writer = tokenfile.FileWriter(out)
    groups = [(tokenfile.pack_directory([i, None], [i, 2]), rng.bytes(100 + i)) for i in range(5)]
    for directory, payload in groups:
        writer.add(directory, payload, 2, 9)
    writer.close()
    data = out.getvalue()
    assert list(tokenfile.read_groups(pa.BufferReader(data))) == groups
    assert tokenfile.unpack_directory(groups[3][0]) == ([3, None], [3, 2])
    # the former coder's files are refused, not misread
    with pytest.raises(ValueError, match="not a token-id file"):
        list(tokenfile.read_groups(pa.BufferReader(data[:-8] + b"IDMIXRC2")))
    for at in (30, len(data) - 40, len(data) - 3):
        with pytest.raises((ValueError, zlib.error)):
            list(tokenfile.read_groups(pa.BufferReader(data[:at] + bytes([data[at] ^ 1]) + data[at + 1 :])))


def test_small_groups_and_files(spark, docs):
    """Documents over many groups, files of few ids, repeated ids and the smallest id."""
    extra = spark.createDataFrame([(-(1 << 63), "least"), (4, "again " * 300), (4, "again " * 300)], "doc_id long, text string")
    rows = docs.select("doc_id", "text").unionByName(extra)
    manifest = tokenfile.write(rows, group=50, file_ids=200)
    assert manifest.count() > 3
    key = lambda r: (r["start"], r["doc_id"], r["n_tokens"], r["ids_crc32"])
    got = sorted(map(key, tokenfile.read(manifest).collect()))
    want = sorted(map(key, tokenfile.read(tokenfile.write(rows)).collect()))
    assert sorted(x[1:] for x in got if x[1] is not None) == sorted(x[1:] for x in want if x[1] is not None)
    assert got[1][1] == -(1 << 63) and [x[0] for x in got] == np.cumsum([0, *(x[2] for x in got)])[:-1].tolist()


def test_token_files(docs, nothing, texts):
    rows = tokenfile.read(tokenfile.write(docs), with_ids=True).orderBy("start").collect()
    tok, at = tokens.library(), 0
    assert [r["doc_id"] for r in rows] == sorted([None, 3, *range(len(texts))], key=lambda x: -1 if x is None else x)
    for r in rows:
        ids = tok.encode(texts[r["doc_id"]] or "" if r["doc_id"] is not None else "null id", add_special_tokens=False).ids + [2]
        assert (r["start"], r["n_tokens"], r["ids"]) == (at, len(ids), ids)
        assert r["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        at += len(ids)
    assert tokenfile.read(tokenfile.write(nothing)).count() == 0


def optimum(items, room):
    items, best = sorted(items, reverse=True), [len(items)]

    def go(i, bins):
        if len(bins) >= best[0]:
            return
        if i == len(items):
            best[0] = len(bins)
            return
        for k in {b: k for k, b in enumerate(bins) if b >= items[i]}.values():
            bins[k] -= items[i]
            go(i + 1, bins)
            bins[k] += items[i]
        go(i + 1, [*bins, room - items[i]])

    go(0, [])
    return best[0]


def test_packing_plan():
    rng, extra = random.Random(2), 0
    for _ in range(200):
        room = rng.choice([10, 20, 50])
        items = [rng.randint(1, room) for _ in range(rng.randint(0, 10))]
        segments, n, fixed = packing.plan(Counter(items), room)
        held = {}
        for size, _, ranks, first, each, offset in segments:
            for k in range(ranks):
                held.setdefault(first + k // each, []).append((offset + k % each * size, size))
        assert sorted(s for b in held.values() for _, s in b) == sorted(items) and sorted(held) == list(range(n))
        for b in held.values():
            at = 0
            for offset, size in sorted(b):
                assert offset == at
                at += size
            assert at <= room
        # fixed sets are part of some optimum: the reduction alone never costs a bin
        p = packing._Plan(Counter(items), room)
        p.reduce()
        rest = [s for s, c in p.left.items() for _ in range(c)]
        best = optimum(items, room)
        assert p.fixed + optimum(rest, room) == best
        extra += n - best
    assert extra <= 4
    # two items that don't fit into the partner's place: the largest partner doesn't dominate
    assert packing.plan(Counter([2000, 1900, 1600, 1500, 550, 500]), 4096)[1] == 2


def test_packing_query(docs, nothing, texts):
    rows = packing.pack(docs, capacity=16, with_ids=True).collect()
    tok, got, places = tokens.library(), {}, {}
    for r in rows:
        assert r["length"] == len(r["ids"]) <= 16 and r["start"] == 16 * r["piece"]
        assert r["ids_crc32"] == zlib.crc32(np.array(r["ids"], "<u4").tobytes())
        got.setdefault(r["doc_id"], []).append((r["piece"], r["ids"]))
        places.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for i, t in enumerate(texts):
        if i != 3:
            assert [x for _, p in sorted(got[i]) for x in p] == tok.encode(t or "", add_special_tokens=False).ids + [1]
    assert len(got[3]) == 2 and None in got
    for b in places.values():
        at = 0
        for offset, n in sorted(b):
            assert offset == at
            at += n
        assert at <= 16
    assert packing.pack(nothing).count() == 0


def test_language(spark, nothing):
    rng = random.Random(5)
    say = lambda parts, n: " ".join("".join(rng.choice(parts) for _ in range(rng.randint(1, 4))) for _ in range(n))
    kinds = {"en": ["th", "ing", "er", "and"], "de": ["sch", "ung", "ei", "ß"], "es": ["ción", "ar", "ñ", "do"]}
    rows = [(i, say(kinds[k], 60), k) for i, k in enumerate(list(kinds) * 60)]
    rows += [(900, None, "en"), (901, "12 34 !!", "de"), (902, "", None), (903, "th ing and", None), (903, "th ing and", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = langid.fit(docs)
    found = langid.identify(docs.select("doc_id", "text"), model).withColumn("held_out", langid.held_out(F.col("doc_id"))).collect()
    truth = {i: k for i, _, k in rows}
    held = [r for r in found if r["doc_id"] < 900 and r["held_out"]]
    assert held and sum(r["lang_pred"] == truth[r["doc_id"]] for r in held) / len(held) > 0.98
    for r in found:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) and 0 <= r["score"] <= 1
        if r["doc_id"] in (900, 901, 902):
            assert r["lang_pred"] == "und" and r["rejected"] and r["score"] == 0
    assert not any(r["rejected"] for r in held)
    # cosines by brute force
    count, _ = langid.counts([rows[0][1]])
    v = np.log1p(count[0]) * model.idf
    v /= np.linalg.norm(v)
    r0 = next(r for r in found if r["doc_id"] == 0)
    assert abs(r0["score"] - max(float(v @ c) for c in model.centre)) < 1e-5
    # a text longer than a segment counts the same in pieces
    long = rows[0][1] * 30
    whole = langid.counts([long])[0]
    old, langid.SEGMENT = langid.SEGMENT, 997
    try:
        assert (langid.counts([long])[0] == whole).all()
    finally:
        langid.SEGMENT = old
    assert langid.identify(nothing, langid.fit(nothing)).count() == 0
    assert langid.keep_known(docs).columns == docs.columns


BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def valid(kind, value):
    d = [int(c) for c in value if c.isdigit()]
    if kind == "ip":
        return all(int(x) <= 255 for x in value.split("."))
    if kind == "card":
        luhn = sum(x if i % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for i, x in enumerate(reversed(d)))
        return 16 <= len(d) <= 19 and luhn % 10 == 0
    return kind == "email" or 8 <= len(d) <= 15


def test_base_patterns(spark, nothing):
    rng = random.Random(3)
    rows = ["", None, "a.b@c.de@f.gh x@y.z_d@e.f.g.", "1.2.3.4.5.6.7.8 256.1.1.1 001.02.3.4 0000255.0.0.1", "4111 1111 1111 1111 4111-1111-1111-1111-1 +1 (212) 555-0199, ++12345678", "1 " * 3000, "7" * 3000, "a" * 3000 + "@b", "a@" + "b." * 3000 + "c", "é😀 a@b.cd 😀+49 (30) 1234567"]
    rows += ["".join(rng.choice("0123456789 .-+()@ab%_") for _ in range(60)) for _ in range(1500)] + ["".join(rng.choice("0123456789.- ") for _ in range(50)) for _ in range(1500)]
    found = pii.base(spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")).collect()
    for r in found:
        for kind, pattern in BASE.items():
            want = [m.span() for m in re.finditer(pattern, rows[r["doc_id"]] or "", re.A) if valid(kind, m.group())]
            assert [(m["start"], m["end"]) for m in r[kind]] == want
    assert pii.find(nothing).count() == 0


def test_disclosure(spark):
    """A term beside one entity only, in three texts, is a span; common words and single texts aren't."""
    rows = [(i, f"Contact Mister Quaxolotl at joe@ex.com or {w} please", "k") for i, w in enumerate(["tomorrow", "yesterday", "monday", "sunday"])]
    rows += [(9, "nothing here", "k"), (10, None, "k"), (11, "Seldomword beside ann@ex.org only once", "k"), (0, rows[0][1], "k")]
    rows += [(20 + i, "filler text please contact mister tomorrow", "k") for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, spans string")
    got = {r["doc_id"]: r["spans"] for r in pii.find(docs).collect()}
    assert got[1] == "email:28:38,term:15:24" and got[11] == "email:18:28" and got[9] == got[10] == got[25] == ""
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(docs).collect()}
    assert clean[2] == "Contact Mister  at <EMAIL> or monday please" and clean[11] == "Seldomword beside <EMAIL> only once"
    assert clean[10] is None and clean[25] == rows[-1][1] and pii.sanitise(docs).columns == docs.columns
    # the measure by hand: n(t)=n(e)=n(t,e)=5 rows of 48 gives share 1
    found = pii.base(docs)
    telling, _ = pii.disclosures(docs, found)
    r = telling.first()
    assert (r["entity"], r["term"]) == ("email:joe@ex.com", "quaxolotl") and abs(r["share"] - 1) < 1e-9


def test_many_matches_in_one_text(spark):
    """Places over block borders, and a text of several hundred thousand characters, in seconds."""
    for n in (255, 256, 257, 1000):
        text = "é " + " ".join(f"a{k}@b.cd" for k in range(n))
        r = pii.base(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
        assert [(m["start"], m["end"]) for m in r["email"]] == [m.span() for m in re.finditer(BASE["email"], text)]
    text = " ".join(f"10.0.{k % 256}.{k % 99} word{k}" for k in range(30_000))
    r = pii.base(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert len(r["ip"]) == 30_000 and r["ip"][-1]["end"] == text.rindex(" word")


def test_disclosure_of_seldom_entities(spark):
    """Entities of one text, and of one domain, have telling terms, wherever these stand in the text."""
    far = " filler" * 40
    rows = [(0, f"Zebulon{far} write to one@alone.example and Zebulon reads filler", "k")]
    rows += [(1 + i, f"Quillfeather{far} mail user{i}@firm.example", "k") for i in range(20)]
    rows += [(100 + i, f"filler text please write to mail and reads {i}", "k") for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, spans string")
    spans = {r["doc_id"]: r["spans"] for r in pii.find(docs).collect()}
    places = [m.span() for m in re.finditer("Zebulon", rows[0][1])]
    assert [tuple(map(int, x.split(":")[1:])) for x in spans[0].split(",") if x.startswith("term")] == places and len(places) == 2
    assert all("term:0:12" in spans[1 + i].split(",") and spans[1 + i].count("term") == 1 for i in range(20))
    assert not any(spans[100 + i] for i in range(3000))
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(docs).collect()}
    assert "Zebulon" not in clean[0] and "Quillfeather" not in clean[5] and clean[100] == rows[21][1]


def test_unknown_languages_are_rejected():
    """Texts of a language left out of training, and random letters, are rejected; known texts stay."""
    rng = random.Random(9)
    kinds = {"en": ["th", "ing", "er", "and"], "de": ["sch", "ung", "ei", "lich"], "es": ["cion", "ar", "que", "do"], "nl": ["ij", "een", "oor", "aan"]}
    say = lambda parts: " ".join("".join(rng.choice(parts) for _ in range(rng.randint(1, 4))) for _ in range(60))
    noise = [" ".join("".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6)) for _ in range(60)) for _ in range(100)]
    for out in kinds:
        known = [k for k in kinds if k != out] * 100
        model = langid.train([say(kinds[k]) for k in known], known)
        assert model.predict([say(kinds[out]) for _ in range(100)])[2].mean() > 0.95 and model.predict(noise)[2].mean() > 0.95
        assert model.predict([say(kinds[k]) for k in known])[2].mean() < 0.02


def test_disclosing_words_are_listed_once(spark):
    """Texts are kept once, without a second copy, and a term of a text is one row, also where a match cuts it."""
    rows = ["a@b.cordelia mine", "a@b.coméabc mine alone", "call a@b.co cordelia mine", None, "mine"]
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    _, texts, beside = pii._disclosures(docs, pii.base(docs), prior=9.0)
    assert "outside" not in texts.columns
    terms = [(r["digest"], r["term"], r["held"]) for r in beside.collect()]
    assert len({t[:2] for t in terms}) == len(terms)
    assert {(t, h) for _, t, h in terms if t in ("coméabc", "cordelia")} == {("coméabc", True), ("cordelia", True)}
