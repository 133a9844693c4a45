"""Layout and search order by measured sizes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemspark.baskets import Baskets, Encoded, Threshold, encode, label_sets
from itemspark.eclat import CLASS_BYTES, mine_classes


def choose_layout(e: Encoded) -> str:
    """Level-1 sizes: lists, masks of whole shards, or differences where items are dense.

    Differences are never chosen where complements would be four times the lists or more.
    """
    ids, m = e.dict.agg(F.sum("support"), F.count("*")).first()
    if not m:
        return "tidset"
    gone = m * e.n - ids
    masks = m * ((e.n + 63) // 64) * 2
    if gone <= ids:
        return "diffset"
    return "bitmask" if masks < ids and gone < 4 * ids else "tidset"


def choose_depth(e: Encoded, cores: int = 8) -> int:
    """Levels grown breadth first before classes are walked: another one where items are few for the cores.

    Classes that would not fit into a task stay breadth first whatever is chosen here.
    """
    return 1 if e.dict.count() >= 4 * cores else 2


def mine(b: Baskets, threshold: Threshold, *, cores: int = 8, order: str = "id", max_k: int | None = None, class_limit: int = CLASS_BYTES) -> DataFrame:
    """(itemset, k, support): breadth first until classes fit into a task, then depth first."""
    e = encode(b, threshold, order=order)
    return label_sets(mine_classes(e, choose_layout(e), split_depth=choose_depth(e, cores), max_k=max_k, class_limit=class_limit), e.dict)
