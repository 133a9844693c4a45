"""Quality rules with an isolation forest on rule statistics.

Every whole text gives a vector of rule statistics. The random splits of a forest are drawn
between values of random rows (the method's own parameter: ``trees`` x ``subsample`` rows);
the size of each leaf, and so each path length, is counted over all rows. Texts that few
splits isolate are anomalous. The score above which a text is rejected is found among all
scores of labelled rows.

Defined results: a null or empty text has all statistics 0 and fails the base rule; a null
id is kept as null; repeated rows are judged each; a score equal to the threshold rejects; a
labelled id with several texts counts once, by the least of their statistics, one with both
labels not at all; very long texts are read whole; an empty table gives an empty result;
without usable labels only the base rule rejects. Columns of the input other than the id
and the text are never read by the statistics, so clashing names do no harm.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemspark.llm import textbuf
from itemspark.session import cut, ship

WINDOW = 8
COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
#: The counts as ratios, so that long texts are no anomalies, and two more shares of characters. Each
#: family has a forest and a threshold of its own: statistics that set few bad texts apart (as
#: repetition on the given labels) would else hide those that do.
FAMILIES = {"characters": ["symbol_share", "upper_share", "mark_share"], "words": ["word_length"], "repetition": ["dup_line_share", "repeat_share"]}
FEATURES = [f for family in FAMILIES.values() for f in family]

_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
_MARK = np.zeros(256, bool)
_MARK[list(b"!?")] = True


def statistics(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Counts (rows x COUNTS) and features (rows x FEATURES) of a column of texts."""
    counts = np.zeros((len(column), len(COUNTS)), np.int64)
    feats = np.zeros((len(column), len(FEATURES)))
    for lo, hi in textbuf.slices(column):
        counts[lo:hi], feats[lo:hi] = _statistics(column.slice(lo, hi - lo))
    return counts, feats


def _duplicate_lines(text: str | None) -> int:
    """Lines with a word that equal an earlier line."""
    lines = (text or "").split("\n")
    if len(set(lines)) == len(lines):
        return 0
    seen: set[str] = set()
    twice = 0
    for x in lines:
        if x in seen:
            twice += bool(x.strip(" \t\n\x0b\x0c\r"))
        else:
            seen.add(x)
    return twice


def _statistics(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    buf, offs = textbuf.layout(column)
    rows = len(column)
    start, end, row = textbuf.words(buf, offs)
    n_words = np.bincount(row, minlength=rows)
    head = (buf & 0xC0) != 0x80
    ink = head & ~textbuf.SPACE[buf]
    word_chars, chars = textbuf.per_row(ink, offs), textbuf.per_row(head, offs)
    symbols, upper, marks = (textbuf.per_row(kind[buf], offs) for kind in (_SYMBOL, _UPPER, _MARK))
    hashes = textbuf.span_hashes(buf, start, end)

    key, at = textbuf.windows(hashes, row, WINDOW)
    key = key ^ textbuf.mix(row[at].astype(np.uint64) + np.uint64(1))
    order = np.argsort(key)
    same = key[order][1:] == key[order][:-1]
    again = np.zeros(len(key), bool)
    again[order[1:][same]] = True
    again[order[:-1][same]] = True
    cover = np.zeros(len(start) + 1, np.int64)
    np.add.at(cover, at[again], 1)
    np.add.at(cover, at[again] + WINDOW, -1)
    repeat = np.bincount(row[np.cumsum(cover[:-1]) > 0], minlength=rows)

    dup_lines = np.array([_duplicate_lines(x) for x in column.to_pylist()], np.int64)
    c, w = np.maximum(chars, 1), np.maximum(n_words, 1)
    lines = textbuf.per_row(buf == 10, offs) + 1
    counts = np.column_stack([n_words, word_chars, symbols, dup_lines, repeat])
    feats = np.column_stack([symbols / c, upper / c, marks / c, word_chars / w, dup_lines / lines, repeat / w])
    return counts, feats


def base_failed(counts: np.ndarray, least_words: int = 20, repeat_percent: int = 30) -> np.ndarray:
    words, repeat = counts[:, 0], counts[:, 4]
    return (words < least_words) | (100 * repeat > repeat_percent * words)


def _mean_path(n: float) -> float:
    """Expected path length of an unsuccessful search among ``n`` rows."""
    if n <= 1:
        return 0.0
    return 1.0 if n == 2 else 2 * (np.log(n - 1) + 0.5772156649015329) - 2 * (n - 1) / n


@dataclass
class IsolationForest:
    """Random-split trees in complete-tree layout (children of i: 2i+1 and 2i+2)."""

    feature: np.ndarray
    cut: np.ndarray
    path: np.ndarray
    norm: float
    threshold: float = 1.5

    @classmethod
    def fit(cls, x: np.ndarray, trees: int = 100, subsample: int = 256, seed: int = 7) -> IsolationForest:
        rng = np.random.default_rng(seed)
        size = min(subsample, len(x))
        height = max(1, int(np.ceil(np.log2(max(size, 2)))))
        n = 2 ** (height + 1) - 1
        feature, cutat, path = np.full((trees, n), -1, np.int16), np.zeros((trees, n)), np.zeros((trees, n))
        for t in range(trees):
            todo = [(0, 0, x[rng.choice(len(x), size, replace=False)] if size else x)]
            while todo:
                i, depth, part = todo.pop()
                low, high = (part.min(0), part.max(0)) if len(part) else (np.zeros(0), np.zeros(0))
                usable = np.flatnonzero(high > low)
                if depth == height or not len(usable):
                    path[t, i] = depth + _mean_path(len(part))
                    continue
                f = rng.choice(usable)
                c = rng.uniform(low[f], high[f])
                feature[t, i], cutat[t, i] = f, c
                right = part[:, f] >= c
                todo += [(2 * i + 1, depth + 1, part[~right]), (2 * i + 2, depth + 1, part[right])]
        return cls(feature, cutat, path, max(_mean_path(size), 1e-9))

    def leaves(self, x: np.ndarray) -> Iterator[np.ndarray]:
        """The leaf of each row, tree by tree."""
        rows = np.arange(len(x))
        for feature, cutat in zip(self.feature, self.cut, strict=True):
            at = np.zeros(len(x), np.int64)
            while True:
                f = feature[at]
                inner = f >= 0
                if not inner.any():
                    break
                at = np.where(inner, 2 * at + 1 + (x[rows, f] >= cutat[at]), at)
            yield at

    def score(self, x: np.ndarray) -> np.ndarray:
        """2 to the minus (mean path / expected path): near 1 for anomalies."""
        total = np.zeros(len(x))
        for at, path in zip(self.leaves(x), self.path, strict=True):
            total += path[at]
        return 2.0 ** (-total / len(self.path) / self.norm)

    def sizes(self, x: np.ndarray) -> np.ndarray:
        """Rows in each leaf (trees x nodes)."""
        return np.stack([np.bincount(at, minlength=self.path.shape[1]) for at in self.leaves(x)])

    def weigh(self, sizes: np.ndarray) -> None:
        """Path lengths by the rows of the whole table that end in each leaf."""
        depth = np.floor(np.log2(np.arange(1, sizes.shape[1] + 1)))
        values, at = np.unique(sizes, return_inverse=True)
        self.path = np.where(self.feature < 0, depth + np.array([_mean_path(n) for n in values.tolist()])[at].reshape(sizes.shape), 0.0)
        self.norm = max(_mean_path(int(sizes[0].sum())), 1e-9)

    def calibrate(self, score: np.ndarray, good: np.ndarray, most_good_lost: float = 0.01) -> None:
        """The threshold that best separates labelled rows, losing few good ones; above 1, where no score is, if none does.

        Among the cuts that reject at most ``most_good_lost`` of the good rows, the one
        with the largest (bad rejected share - good rejected share).
        """
        self.threshold = 1.5
        n_good, n_bad = int(good.sum()), int((~good).sum())
        if not n_good or not n_bad:
            return
        order = np.argsort(-score, kind="stable")
        s, g = score[order], good[order]
        lost, caught = np.cumsum(g) / n_good, np.cumsum(~g) / n_bad
        ok = np.append(s[1:] < s[:-1], True) & (lost <= most_good_lost)
        if ok.any() and (gain := np.where(ok, caught - lost, -1)).max() > 0:
            k = int(gain.argmax())
            self.threshold = float((s[k] + s[k + 1]) / 2) if k + 1 < len(s) else float(s[k]) - 1e-12


@dataclass
class RuleForests:
    """A forest for each family of statistics; a text is rejected if any finds it anomalous."""

    forests: dict[str, IsolationForest]

    @classmethod
    def fit(cls, x: np.ndarray, trees: int = 100, subsample: int = 256, seed: int = 7) -> RuleForests:
        return cls({name: IsolationForest.fit(cls.of(name, x), trees, subsample, seed) for name in FAMILIES})

    @staticmethod
    def of(name: str, x: np.ndarray) -> np.ndarray:
        return x[:, [FEATURES.index(f) for f in FAMILIES[name]]]

    def judge(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The largest score as a part of its threshold, and whether any reaches it."""
        part, over = np.zeros(len(x)), np.zeros(len(x), bool)
        for name, forest in self.forests.items():
            score = forest.score(self.of(name, x))
            part, over = np.maximum(part, score / forest.threshold), over | (score >= forest.threshold)
        return part, over


def _stats_of(df: DataFrame, keep: list[str], text: str) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            counts, feats = statistics(b.column(len(keep)))
            cols = [*(b.column(i) for i in range(len(keep))), pa.array(base_failed(counts)), *(pa.array(feats[:, i]) for i in range(len(FEATURES)))]
            yield pa.RecordBatch.from_arrays(cols, names=[*keep, "__failed", *FEATURES])

    sent = df.select(*keep, F.col(text).cast("string").alias("__text"))
    kinds = [f"`{n}` {t}" for n, t in sent.dtypes[:-1]]
    return sent.mapInArrow(run, ", ".join([*kinds, "__failed boolean", *(f"{f} double" for f in FEATURES)]))


def _weigh(stats: DataFrame, forests: RuleForests) -> None:
    """Count the leaves' rows over the whole table: a task sends its sums, the driver gets one for each leaf."""
    model = stats.sparkSession.sparkContext.broadcast(forests)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = None
        for b in batches:
            x = np.column_stack([c.to_numpy() for c in b.columns])
            part = np.stack([forest.sizes(RuleForests.of(name, x)) for name, forest in model.value.forests.items()])
            found = part if found is None else found + part
        if found is not None:
            at = np.flatnonzero(found)
            yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(found.ravel()[at], pa.int64())], names=["leaf", "n"])

    sums = stats.select(*FEATURES).mapInArrow(run, "leaf long, n long").groupBy("leaf").agg(F.sum("n").alias("n")).toPandas()
    every = np.zeros((len(forests.forests), *next(iter(forests.forests.values())).path.shape), np.int64)
    every.ravel()[sums["leaf"].to_numpy(np.int64)] = sums["n"].to_numpy(np.int64)
    for forest, sizes in zip(forests.forests.values(), every, strict=True):
        forest.weigh(sizes)


def _scores(labelled: DataFrame, forests: RuleForests) -> DataFrame:
    """Good and bad rows of each distinct score of each family, from columns __good and FEATURES."""
    model = labelled.sparkSession.sparkContext.broadcast(forests)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            good, x = b.column(0).to_numpy() == 1, np.column_stack([c.to_numpy() for c in b.columns[1:]])
            for name, forest in model.value.forests.items():
                score, at = np.unique(forest.score(RuleForests.of(name, x)), return_inverse=True)
                sums = [np.bincount(at[kind], minlength=len(score)) for kind in (good, ~good)]
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(score), pa.string()), pa.array(score, pa.float64()), *(pa.array(n, pa.int64()) for n in sums)], names=["family", "score", "good", "bad"])

    found = labelled.select("__good", *FEATURES).mapInArrow(run, "family string, score double, good long, bad long")
    return cut(found.groupBy("family", "score").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad")), "rule-scores")


def _thresholds(scores: DataFrame, most_good_lost: float) -> dict[str, float]:
    """What ``IsolationForest.calibrate`` finds, from all scores: sums within bins of scores, and of the bins above."""
    binned = scores.withColumn("bin", F.floor(F.col("score") * 65536))
    above = Window.partitionBy("family").orderBy(F.desc("bin")).rowsBetween(Window.unboundedPreceding, -1)
    every, within = Window.partitionBy("family"), Window.partitionBy("family", "bin").orderBy(F.desc("score"))
    bins = binned.groupBy("family", "bin").agg(F.sum("good").alias("g"), F.sum("bad").alias("b"))
    bins = bins.select("family", "bin", *(F.coalesce(F.sum(n).over(above), F.lit(0)).alias(f"{n}_above") for n in "gb"), *(F.sum(n).over(every).alias(f"{n}_all") for n in "gb"))
    cuts = binned.join(bins, ["family", "bin"]).withColumns({"g": F.sum("good").over(within), "b": F.sum("bad").over(within)})
    cuts = cuts.select("family", "score", *(F.expr(f"({n}_above + {n}) / nullif({n}_all, 0)").alias(name) for n, name in (("g", "lost"), ("b", "caught"))))
    best = cuts.filter((F.col("lost") <= most_good_lost) & (F.col("caught") > F.col("lost"))).groupBy("family").agg(F.max(F.struct(F.expr("caught - lost").alias("gain"), "score"))["score"].alias("cut"))
    limit = {r["family"]: r["cut"] for r in best.collect()}
    if not limit:
        return {}
    under = F.lit(False)
    for name, s in limit.items():
        under = under | ((F.col("family") == name) & (F.col("score") < F.lit(s)))
    below = {r["family"]: r["s"] for r in scores.filter(under).groupBy("family").agg(F.max("score").alias("s")).collect()}
    return {name: float((s + below[name]) / 2) if name in below else s - 1e-12 for name, s in limit.items()}


def fit_rules(docs: DataFrame, labels: DataFrame, *, doc_id: str = "doc_id", text: str = "text", trees: int = 100, subsample: int = 256, most_good_lost: float = 0.002, seed: int = 7) -> RuleForests:
    """Grow the forests, weigh their leaves by all rows and find their thresholds by all labelled ids.

    trees, subsample: the random splits of each forest lie between values of about ``trees *
    subsample`` rows, drawn one by one from the whole table (repeated rows too) by a hash of id,
    text and place. The driver holds those rows and one number for each leaf.
    """
    ship(docs.sparkSession)
    draw = F.pmod(F.xxhash64("__id", "__text", F.monotonically_increasing_id(), F.lit(seed)), F.lit(1 << 40)) / float(1 << 40)
    rows = docs.select(F.col(doc_id).alias("__id"), F.col(text).alias("__text")).withColumn("__draw", draw)
    stats = cut(_stats_of(rows, ["__id", "__draw"], "__text"), "rule-statistics")
    want, total = trees * subsample, stats.count()
    grown = (stats if total <= want else stats.filter(F.col("__draw") <= want / total)).select(*FEATURES).toPandas()
    # the order in which rows arrive doesn't matter
    x = grown.to_numpy(float)
    forests = RuleForests.fit(x[np.lexsort(x.T[::-1])], trees, subsample, seed)
    _weigh(stats, forests)

    marks = labels.select(F.col("doc_id").alias("__id"), F.col("quality").cast("int").alias("__good")).dropna().groupBy("__id").agg(F.min("__good").alias("__good"), F.max("__good").alias("__most")).filter("__good = __most")
    of_id = stats.filter(F.col("__id").isNotNull()).groupBy("__id").agg(F.min(F.struct("__failed", *FEATURES)).alias("s"))
    labelled = of_id.filter("not s.__failed").join(marks, "__id").select("__good", "s.*")
    for name, threshold in _thresholds(_scores(labelled, forests), most_good_lost).items():
        forests.forests[name].threshold = threshold
    return forests


def judge(docs: DataFrame, forests: RuleForests, *, text: str = "text", prefix: str = "") -> DataFrame:
    """All columns of ``docs`` and, under ``prefix``, the counts, base_failed, anomaly (a part of its threshold) and kept."""
    spark = docs.sparkSession
    ship(spark)
    model = spark.sparkContext.broadcast(forests)
    at = docs.columns.index(text)
    names = [f"{prefix}{c}" for c in [*COUNTS, "base_failed", "anomaly", "kept"]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            counts, feats = statistics(b.column(at))
            failed, (part, over) = base_failed(counts), model.value.judge(feats)
            more = [*(pa.array(counts[:, i]) for i in range(len(COUNTS))), pa.array(failed), pa.array(part), pa.array(~failed & ~over)]
            yield pa.RecordBatch.from_arrays([*b.columns, *more], names=[*b.schema.names, *names])

    kinds = [*(f"`{n}` {t}" for n, t in docs.dtypes), *(f"`{n}` {t}" for n, t in zip(names, ["long"] * len(COUNTS) + ["boolean", "double", "boolean"], strict=True))]
    return docs.mapInArrow(run, ", ".join(kinds))


def keep_good(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that the rules keep, with its columns."""
    forests = fit_rules(docs, labels, **options)
    text = options.get("text", "text")
    judged = judge(docs, forests, text=text, prefix="__rule_")
    return judged.filter(F.col("__rule_kept")).select(*(F.col(f"`{c}`") for c in docs.columns))
