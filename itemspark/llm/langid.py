"""Language identification by the nearest of several centroids per language.

A text is a TF-IDF vector of hashed character n-grams (pairs and triples around each letter, word borders included) of its whole lower-cased length, scaled to length one. The
vectors of a language's training texts are clustered by spherical k-means; a text takes the
language of the centroid with the largest cosine. A text is rejected as no known language when
even that cosine is below the centroid language's limit. Limits are calibrated on the training
texts: each language is left out in turn, and its texts are foreign to the centroids that are then
nearest. A limit lies midway between the cosine that all but ``outlying`` of the language's own
texts reach (against centroids of the other half of them) and the one that as few foreign texts
exceed, and at the former where foreign texts go beyond it.

Training texts are a bounded sample: about ``per_language`` rows of each language, drawn one by one by
a hash of id, text length and place. They are counted where they lie, whole; what comes to the driver
is at most 24 KB of counts for each, whatever a text's length. More than ``languages``
different values of the language column are an error, not a sample.

Defined results: a null text, or one without a letter, is ``und`` with score 0 and rejected; rows
with a null language are never learned from; without training rows all is ``und``; equal cosines go
to the language that sorts first; a cosine equal to the limit is accepted; very long texts are
counted piece by piece; repeated rows are judged each; an empty table gives an empty result; other
columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from itemspark.session import ship

DIMENSIONS = 4096
UNKNOWN = "und"
#: Characters whose n-grams are held at once.
SEGMENT = 1 << 20

_letters: list[np.ndarray] = []


def _is_letter() -> np.ndarray:
    if not _letters:
        _letters.append(np.fromiter((not 0xD800 <= c < 0xE000 and chr(c).isalpha() for c in range(0x110000)), bool, 0x110000))
    return _letters[0]


def _hash(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return ((x ^ (x >> np.uint64(32))) & np.uint64(DIMENSIONS - 1)).astype(np.int64)


def counts(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """n-gram counts (texts x DIMENSIONS) and numbers of letters."""
    letter = _is_letter()
    out = np.zeros((len(texts), DIMENSIONS), np.float32)
    letters = np.zeros(len(texts), np.int64)
    lo = 0
    while lo < len(texts):
        hi, size = lo, 0
        while hi < len(texts) and (hi == lo or size + len(texts[hi] or "") < SEGMENT // 8) and hi - lo < 64:
            size += len(texts[hi] or "")
            hi += 1
        parts = [(t or "").lower() for t in texts[lo:hi]]
        # a long text is counted piece by piece, each with its neighbours' characters
        code = np.frombuffer(" ".join(["", *parts, ""]).encode("utf-32-le", "surrogatepass"), np.uint32)
        owner = np.repeat(np.arange(len(parts)), [len(p) + 1 for p in parts])
        grid = np.zeros((hi - lo) * DIMENSIONS, np.int64)
        for at in range(1, len(code) - 1, SEGMENT):
            piece = code[at - 1 : min(at + SEGMENT, len(code) - 1) + 1]
            is_letter = letter[piece]
            c = np.where(is_letter, piece, 32).astype(np.uint64)
            mid = np.flatnonzero(is_letter[1:-1]) + 1
            row = owner[at - 1 + mid]
            a, b, d = c[mid - 1], c[mid], c[mid + 1]
            pair = (a << np.uint64(21)) | b
            for n, gram in enumerate((pair, (pair << np.uint64(21)) | d), 1):
                grid += np.bincount(row * DIMENSIONS + _hash(gram * np.uint64(4) + np.uint64(n + 1)), minlength=len(grid))
            letters[lo:hi] += np.bincount(row, minlength=hi - lo)
        out[lo:hi] = grid.reshape(hi - lo, DIMENSIONS)
        lo = hi
    return out, letters


@dataclass
class Centroids:
    languages: list[str]
    idf: np.ndarray
    centre: np.ndarray
    of: np.ndarray
    limit: np.ndarray

    def vectors(self, count: np.ndarray) -> np.ndarray:
        v = np.log1p(count) * self.idf
        return v / np.maximum(np.sqrt((v * v).sum(1, keepdims=True)), 1e-9)

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, cosine and rejected for each text."""
        names, scores, rejected = [], [], []
        for lo in range(0, len(texts), 64):
            count, letters = counts(texts[lo : lo + 64])
            if not len(self.centre):
                n = len(count)
                names += [UNKNOWN] * n
                scores.append(np.zeros(n))
                rejected.append(np.ones(n, bool))
                continue
            likeness = self.vectors(count) @ self.centre.T
            best = likeness.argmax(1)
            lang, score = self.of[best], np.clip(likeness[np.arange(len(best)), best].astype(float), 0, 1)
            names += [self.languages[k] if n else UNKNOWN for k, n in zip(lang.tolist(), letters.tolist(), strict=True)]
            scores.append(np.where(letters > 0, score, 0.0))
            rejected.append((letters == 0) | (score < self.limit[lang]))
        join = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
        return names, join(scores, float), join(rejected, bool)


def _k_means(x: np.ndarray, k: int, rounds: int, rng: np.random.Generator) -> np.ndarray:
    centre = x[rng.choice(len(x), min(k, len(x)), replace=False)]
    for _ in range(rounds):
        near = (x @ centre.T).argmax(1)
        for j in range(len(centre)):
            if (near == j).any():
                m = x[near == j].mean(0)
                centre[j] = m / max(float(np.sqrt((m * m).sum())), 1e-9)
    return centre


def train(texts: list[str], langs: list[str], **options) -> Centroids:
    return train_counts(*counts(texts), langs, **options)


def train_counts(count: np.ndarray, letters: np.ndarray, langs: list[str], *, clusters: int = 3, rounds: int = 8, outlying: float = 0.005, seed: int = 5) -> Centroids:
    rng = np.random.default_rng(seed)
    use = letters > 0
    count, lang = count[use], np.array(langs, object)[use]
    names = sorted(set(lang.tolist()))
    idf = (np.log((1 + len(count)) / (1 + (count > 0).sum(0))) + 1).astype(np.float32)
    model = Centroids(names, idf, np.zeros((0, DIMENSIONS), np.float32), np.zeros(0, np.int64), np.zeros(len(names)))
    centre, of = [], []
    for k, name in enumerate(names):
        x = model.vectors(count[lang == name])
        c = _k_means(x, clusters, rounds, rng)
        centre.append(c)
        of += [k] * len(c)
    if centre:
        model.centre, model.of = np.concatenate(centre), np.array(of)
    foreign = [[np.zeros(1)] for _ in names]
    for k, name in enumerate(names if len(names) > 1 else []):
        near = model.vectors(count[lang == name]) @ model.centre.T
        near[:, model.of == k] = -1
        for j in range(len(names)):
            foreign[j].append(near.max(1)[model.of[near.argmax(1)] == j])
    for k, name in enumerate(names):
        x = model.vectors(count[lang == name])
        halves = [x[0::2], x[1::2]] if len(x) > 1 else [x, x]
        own = np.concatenate([(a @ _k_means(b, clusters, rounds, rng).T).max(1) for a, b in (halves, halves[::-1])])
        low, high = np.quantile(own, outlying), np.quantile(np.concatenate(foreign[k]), 1 - outlying)
        model.limit[k] = low if high >= low else (low + high) / 2
    return model


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", per_language: int = 1000, languages: int = 1000, **options) -> Centroids:
    """Centroids from a bounded sample of the rows that are not held out."""
    ship(docs.sparkSession)
    rows = docs.select(F.col(doc_id).alias("id"), F.col(text).cast("string").alias("text"), F.col(lang).cast("string").alias("lang")).filter("lang is not null and text is not null")
    rows = rows.filter(~held_out(F.col("id")))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).limit(languages + 1).collect()}
    if len(sizes) > languages:
        raise ValueError(f"more than {languages} languages")
    if not sizes:
        return train([], [], **options)
    share = F.create_map(*[x for name, n in sizes.items() for x in (F.lit(name), F.lit(min(1.0, per_language / n)))])
    draw = F.pmod(F.xxhash64("id", F.length("text"), F.monotonically_increasing_id()), F.lit(1 << 30)) / float(1 << 30)

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 64):
                part = b.slice(lo, 64)
                count, letters = counts(part.column(2).to_pylist())
                at = [np.flatnonzero(c) for c in count]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(letters), pa.array([a.astype("<u2").tobytes() for a in at], pa.binary()), pa.array([c[a].astype("<f4").tobytes() for c, a in zip(count, at, strict=True)], pa.binary())], names=["lang", "draw", "letters", "at", "n"])

    drawn = rows.withColumn("draw", draw).filter(F.col("draw") < F.element_at(share, F.col("lang"))).select("lang", "draw", "text").mapInArrow(counted, "lang string, draw double, letters long, at binary, n binary")
    # the order in which rows arrive doesn't matter
    seen = sorted(drawn.collect(), key=lambda r: (r["lang"], r["draw"], bytes(r["at"]), bytes(r["n"])))
    count = np.zeros((len(seen), DIMENSIONS), np.float32)
    for row, r in zip(count, seen, strict=True):
        row[np.frombuffer(r["at"], "<u2")] = np.frombuffer(r["n"], "<f4")
    return train_counts(count, np.array([r["letters"] for r in seen], np.int64), [r["lang"] for r in seen], **options)


def identify(docs: DataFrame, model: Centroids, *, text: str = "text", prefix: str = "") -> DataFrame:
    """All columns of ``docs`` and, under ``prefix``, lang_pred, score and rejected."""
    spark = docs.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast(model)
    at = docs.columns.index(text)
    names = [f"{prefix}{n}" for n in ("lang_pred", "score", "rejected")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 1024):
                part = b.slice(lo, 1024)
                lang, score, rejected = sent.value.predict(part.column(at).to_pylist())
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(lang, pa.string()), pa.array(score), pa.array(rejected)], names=[*b.schema.names, *names])

    kinds = [*(f"`{n}` {t}" for n, t in docs.dtypes), f"`{names[0]}` string, `{names[1]}` double, `{names[2]}` boolean"]
    return docs.mapInArrow(run, ", ".join(kinds))


def keep_known(docs: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` whose text is in a learned language, with its columns."""
    text = options.get("text", "text")
    judged = identify(docs, fit(docs, **options), text=text, prefix="__lang_")
    return judged.filter(~F.col("__lang_rejected")).select(*(F.col(f"`{c}`") for c in docs.columns))
