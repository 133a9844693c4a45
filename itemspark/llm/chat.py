"""Reply trees to conversations in a chat template.

Nodes name their parent. Iterative self-joins enumerate the path from every root to every leaf:
in round r each leaf's known stretch of ancestors is extended by the same stretch above it, with
pointers to the 2^r-th ancestor, so the rounds grow with the logarithm of the depth and the rows
with the length of the paths asked for. Branches are ranked by score; each chosen path becomes
one conversation.

Format: a turn is ``<|turn|>role\\n`` text ``<|end|>\\n``. Inside role and text a backslash becomes
``\\\\`` and the bar of every ``<|`` is escaped, ``<\\|``, so no text can hold a control string,
and undoing the two gives the text back. The loss mask covers the text of assistant turns.

Defined results: a null text or role is empty; turns with equal numbers follow by role and text;
a null conversation id is one conversation; repeated rows are turns of their own; a node whose
parent does not exist is a root; nodes without a way to a root (on or below a cycle) take no part; an empty table
gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemspark.session import cut, ship

TURN, END = "<|turn|>", "<|end|>\n"


def escape(text: str) -> str:
    return text.replace("\\", "\\\\").replace("<|", "<\\|")


def unescape(text: str) -> str:
    if "\\" not in text:
        return text
    out, at = [], 0
    while (k := text.find("\\", at)) >= 0:
        out += [text[at:k], text[k + 1]]
        at = k + 2
    return "".join([*out, text[at:]])


def format_turns(turns: list[tuple[str, str]], roles: tuple[str, ...] = ("assistant",)) -> tuple[str, list[tuple[int, int]]]:
    """The text of a conversation and its loss mask, as spans of code points."""
    parts: list[str] = []
    spans: list[tuple[int, int]] = []
    at = 0
    for role, text in turns:
        head, body = f"{TURN}{escape(role)}\n", escape(text)
        if role in roles:
            spans.append((at + len(head), at + len(head) + len(body)))
        parts += [head, body, END]
        at += len(head) + len(body) + len(END)
    return "".join(parts), spans


def parse(text: str) -> list[tuple[str, str]]:
    """The turns of a formatted conversation."""
    out = []
    at = 0
    while at < len(text):
        if not text.startswith(TURN, at):
            raise ValueError("a turn does not start with its mark")
        line = text.index("\n", at)
        end = text.index(END, line)
        out.append((unescape(text[at + len(TURN) : line]), unescape(text[line + 1 : end])))
        at = end + len(END)
    return out


def chain(turns: DataFrame, *, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """Linear conversations as reply trees: each turn replies to the one before it.

    Columns tree, node, parent, score, role, text; a node's number is its place in its tree.
    """
    rows = turns.select(F.col(conv_id).cast("long").alias("tree"), F.col(turn).cast("long").alias("turn"), F.coalesce(F.col(role).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))
    order = Window.partitionBy("tree").orderBy("turn", "role", "text")
    placed = rows.withColumn("node", F.row_number().over(order).cast("long"))
    return placed.select("tree", "node", F.when(F.col("node") > 1, F.col("node") - 1).alias("parent"), F.lit(0.0).alias("score"), "role", "text")


def paths(tree: DataFrame, *, best: int | None = None) -> DataFrame:
    """Rows tree, leaf, rank, depth, node of root-to-leaf paths, the ``best`` of each tree or all.

    A branch's score is the mean score of its nodes; ties go to the smaller leaf.
    """
    links = cut(tree.select("tree", "node", "parent", "score"), "nodes")
    # the tree key may be null, which joins must match
    both = lambda a, b, on: F.expr(f"{a}.tree <=> {b}.tree") & on
    there = links.select(F.col("tree"), F.col("node").alias("up")).distinct()
    known = links.alias("n").join(there.alias("p"), both("n", "p", F.expr("n.parent = p.up"))).select("n.tree", "n.node", F.col("p.up").alias("up"))
    jump = cut(known, "jump0")
    leaves = links.alias("n").join(jump.alias("c"), both("n", "c", F.expr("c.up = n.node")), "left_anti").select("n.tree", F.col("n.node").alias("leaf"))
    found = cut(leaves.select("tree", "leaf", F.col("leaf").alias("node"), F.lit(0).alias("away")), "paths0")
    step, r, total = 1, 0, links.count()
    roots = links.alias("n").join(jump.alias("c"), both("n", "c", F.expr("c.node = n.node")), "left_anti").select("n.tree", F.col("n.node").alias("node"))
    # only nodes with an ancestor so far away stay, so the rounds get smaller; no path without a
    # cycle is longer than the number of nodes
    while step <= total and not jump.isEmpty():
        more = found.alias("f").join(jump.alias("j"), both("f", "j", F.expr("f.node = j.node"))).select("f.tree", "f.leaf", F.col("j.up").alias("node"), (F.col("f.away") + step).alias("away"))
        r += 1
        found = cut(found.unionByName(more), f"paths{r}")
        higher = jump.alias("a").join(jump.alias("b"), both("a", "b", F.expr("a.up = b.node"))).select("a.tree", "a.node", F.col("b.up").alias("up"))
        jump = cut(higher, f"jump{r}")
        step *= 2
    rooted = found.alias("f").join(roots.alias("r"), both("f", "r", F.expr("f.node = r.node")), "left_semi").select("tree", "leaf").distinct()
    found = cut(found.alias("f").join(rooted.alias("r"), both("f", "r", F.expr("f.leaf = r.leaf")), "left_semi"), "paths")
    scored = found.alias("f").join(links.alias("n"), both("f", "n", F.expr("f.node = n.node"))).select("f.tree", "f.leaf", "f.node", "f.away", "n.score")
    branch = scored.groupBy("tree", "leaf").agg(F.avg("score").alias("branch"), F.max("away").alias("last"))
    branch = branch.withColumn("rank", F.row_number().over(Window.partitionBy("tree").orderBy(F.desc("branch"), "leaf")))
    branch = branch.filter(F.col("rank") <= best) if best else branch
    out = found.alias("f").join(branch.alias("b"), both("f", "b", F.expr("f.leaf = b.leaf")))
    return out.select("f.tree", "f.leaf", "b.rank", (F.col("b.last") - F.col("f.away")).alias("depth"), "f.node")


def conversations(tree: DataFrame, *, best: int | None = None, roles: tuple[str, ...] = ("assistant",)) -> DataFrame:
    """One row for each chosen path: tree, rank, leaf, formatted, loss (spans of code points).

    One conversation is one value, so its turns meet in one task; nothing else does.
    """
    ship(tree.sparkSession)
    kept = cut(tree, "tree")
    chosen = paths(kept, best=best).alias("p").join(kept.alias("t"), F.expr("p.tree <=> t.tree and p.node = t.node")).select("p.tree", "p.rank", "p.leaf", F.struct("p.depth", F.coalesce("t.role", F.lit("")).alias("role"), F.coalesce("t.text", F.lit("")).alias("text")).alias("turn"))
    whole = chosen.groupBy("tree", "rank", "leaf").agg(F.array_sort(F.collect_list("turn")).alias("turns"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                part = b.slice(lo, 256)
                made = [format_turns([(t["role"], t["text"]) for t in x], roles) for x in part.column(3).to_pylist()]
                spans = pa.array([[{"start": s, "end": e} for s, e in m[1]] for m in made], pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))
                yield pa.RecordBatch.from_arrays([*part.columns[:3], pa.array([m[0] for m in made], pa.string()), spans], names=["tree", "rank", "leaf", "formatted", "loss"])

    return whole.mapInArrow(run, "tree long, rank int, leaf long, formatted string, loss array<struct<start: long, end: long>>")


def digests(formatted: DataFrame) -> DataFrame:
    """What the formatted text itself gives back: turns and loss mask, as digests."""
    ship(formatted.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: dict[str, list] = {n: [] for n in ("n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")}
            for text, spans in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                turns = parse(text)
                loss = "".join(unescape(text[s["start"] : s["end"]]) for s in spans)
                out["n_turns"].append(len(turns))
                out["turns_sha256"].append(hashlib.sha256("".join(f"{r}\n{t}\n" for r, t in turns).encode("utf-8")).hexdigest())
                out["loss_chars"].append(len(loss))
                out["loss_sha256"].append(hashlib.sha256(loss.encode("utf-8")).hexdigest())
                out["formatted_chars"].append(len(text))
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(v, k) for v, k in zip(out.values(), kinds, strict=True))], names=["tree", *out])

    return formatted.select("tree", "formatted", "loss").mapInArrow(run, "tree long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
