"""BPE encoding by speculation and verification, and decoding.

For each distinct word the longest vocabulary entry is taken again and again from the left
(the proposal). A proposal is what merging gives exactly if every two neighbouring tokens stay
apart when their own text is merged; that test runs on arrays, over all neighbours of a batch of
words at once, by unwinding the two tokens' merges from their common border. Only words with a
failing pair are merged step by step.

Defined results: null and empty texts give no ids and an empty decoded text; a text's special
strings become their ids; repeated rows are encoded each; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemspark.llm import tokens
from itemspark.session import ship

END = "</w>"


class Merges:
    """The vocabulary and merge list, with the arrays that the border test reads."""

    def __init__(self, path: str | None = None) -> None:
        self.path = path
        with open(tokens.vocabulary(path), encoding="utf-8") as f:
            model = json.load(f)["model"]
        self.vocab: dict[str, int] = model["vocab"]
        n = max(max(self.vocab.values()), *tokens.SPECIAL.values()) + 1
        self.text = [""] * n
        for t, i in (self.vocab | tokens.SPECIAL).items():
            self.text[i] = t
        self.rank: dict[tuple[int, int], tuple[int, int]] = {}
        self.left, self.right = np.full(n, -1, np.int64), np.full(n, -1, np.int64)
        self.born = np.full(n, -1, np.int64)
        for r, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            i, j, k = self.vocab[a], self.vocab[b], self.vocab[a + b]
            self.rank.setdefault((i, j), (r, k))
            if self.born[k] < 0:
                self.left[k], self.right[k], self.born[k] = i, j, r
        keys = np.array([i * n + j for i, j in self.rank], np.int64)
        ranks = np.array([r for r, _ in self.rank.values()], np.int64)
        order = np.argsort(keys)
        self.pair_key, self.pair_rank, self.n = keys[order], ranks[order], n
        self.symbol = tokens.byte_symbols()
        self.longest = max(len(t.removesuffix(END)) for t in self.vocab)
        #: Entries that merging their own text doesn't give back are never proposed.
        self.reachable = {t: i for t, i in self.vocab.items() if self.merge(self._atoms(t)) == [i]}
        self.inner = {t: i for t, i in self.reachable.items() if not t.endswith(END)}
        self.final = {t.removesuffix(END): i for t, i in self.reachable.items() if t.endswith(END)}

    def _atoms(self, entry: str) -> list[int]:
        if entry.endswith(END) and len(entry) > len(END):
            body = entry.removesuffix(END)
            return [self.vocab[c] for c in body[:-1]] + [self.vocab[body[-1] + END]]
        return [self.vocab[c] for c in entry] if entry != END else []

    def symbols(self, word: str) -> str:
        return "".join([self.symbol[b] for b in word.encode("utf-8")])

    def merge(self, ids: list[int]) -> list[int]:
        """Exact merging: the lowest-ranked pair, leftmost first, until none is left."""
        get = self.rank.get
        found = [get(p) for p in zip(ids, ids[1:])]
        while True:
            at, best = -1, None
            for k, r in enumerate(found):
                if r is not None and (best is None or r < best):
                    at, best = k, r
            if best is None:
                return ids
            ids[at : at + 2] = [best[1]]
            del found[at]
            if at:
                found[at - 1] = get((ids[at - 1], ids[at]))
            if at < len(found):
                found[at] = get((ids[at], ids[at + 1]))

    def merge_long(self, ids: list[int]) -> list[int]:
        """The same for long words: a heap of pairs over a linked list, n log n."""
        import heapq

        n = len(ids)
        ids, nxt, prv = list(ids), [*range(1, n), -1], [-1, *range(n - 1)]
        heap = [(self.rank[p][0], k, p) for k, p in enumerate(zip(ids, ids[1:])) if p in self.rank]
        heapq.heapify(heap)
        while heap:
            _, k, p = heapq.heappop(heap)
            j = nxt[k]
            if ids[k] != p[0] or j < 0 or ids[j] != p[1]:
                continue
            ids[k], ids[j] = self.rank[p][1], -1
            nxt[k] = nxt[j]
            if nxt[j] >= 0:
                prv[nxt[j]] = k
            for a, b in ((prv[k], k), (k, nxt[k])):
                if a >= 0 and b >= 0 and (q := (ids[a], ids[b])) in self.rank:
                    heapq.heappush(heap, (self.rank[q][0], a, q))
        return [x for x in ids if x >= 0]

    def exact(self, body: str) -> list[int]:
        ids = [self.vocab[c] for c in body[:-1]] + [self.vocab[body[-1] + END]]
        return self.merge(ids) if len(ids) <= 64 else self.merge_long(ids)

    def propose(self, body: str) -> list[int]:
        """Longest entry from the left, the last one with the word's end."""
        out, at, n = [], 0, len(body)
        inner, final, longest = self.inner, self.final, self.longest
        while at < n:
            rest = n - at
            if rest <= longest and (t := final.get(body[at:])) is not None:
                out.append(t)
                return out
            for size in range(min(longest, rest - 1), 0, -1):
                if (t := inner.get(body[at : at + size])) is not None:
                    out.append(t)
                    at += size
                    break
            else:
                return []
        return out

    def apart(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """For each pair of tokens: merging their joined text leaves just these two.

        Walks back in time: the symbols at the border are the last part of ``a`` and the first
        part of ``b``. A merge across the border happens if its rank comes before either
        symbol was taken into a larger one (at equal rank the left place goes first).
        """
        never = np.int64(1) << 40
        a, b = a.astype(np.int64), b.astype(np.int64)
        ok = np.ones(len(a), bool)
        live = np.arange(len(a))
        until_a, until_b = np.full(len(a), never), np.full(len(a), never)
        while len(live):
            key = a * self.n + b
            at = np.minimum(np.searchsorted(self.pair_key, key), len(self.pair_key) - 1)
            rank = np.where(self.pair_key[at] == key, self.pair_rank[at], never)
            joined = (rank < until_a) & (rank <= until_b) & (rank < never)
            ok[live[joined]] = False
            born_a, born_b = self.born[a], self.born[b]
            go = ~joined & ((born_a >= 0) | (born_b >= 0))
            live, a, b, until_a, until_b, born_a, born_b = (x[go] for x in (live, a, b, until_a, until_b, born_a, born_b))
            # at equal birth the left place merged first, so the right token is the younger
            back_a = born_a > born_b
            until_a, until_b = np.where(back_a, born_a, until_a), np.where(back_a, until_b, born_b)
            a, b = np.where(back_a, self.right[a], a), np.where(back_a, b, self.left[b])
        return ok

    def encode(self, keys: list[str]) -> list[list[int]]:
        """Ids of words (as tokens.words gives them)."""
        out: list[list[int]] = [[]] * len(keys)
        bodies: list[tuple[int, str]] = []
        for i, k in enumerate(keys):
            if k.startswith(tokens.WHOLE):
                out[i] = self._whole(k[1:])
            elif k in tokens.SPECIAL:
                out[i] = [tokens.SPECIAL[k]]
            else:
                bodies.append((i, k if k.isascii() else self.symbols(k)))
        for (i, _), ids in zip(bodies, self.encode_bodies([b for _, b in bodies]), strict=True):
            out[i] = ids
        return out

    def encode_bodies(self, bodies: list[str]) -> list[list[int]]:
        proposed = [self.propose(b) for b in bodies]
        size = np.fromiter(map(len, proposed), np.int64, len(proposed))
        flat = np.fromiter((x for p in proposed for x in p), np.int64, int(size.sum()))
        word = np.repeat(np.arange(len(bodies)), size)
        inside = np.flatnonzero(word[1:] == word[:-1])
        failed = size == 0
        if len(inside):
            pair, back = np.unique(flat[inside] * self.n + flat[inside + 1], return_inverse=True)
            good = self.apart(pair // self.n, pair % self.n)[back]
            failed[word[inside[~good]]] = True
        for i in np.flatnonzero(failed).tolist():
            proposed[i] = self.exact(bodies[i])
        return proposed

    def _whole(self, text: str) -> list[int]:
        """A text outside the safe range: the library cuts it, this class encodes the words."""
        tok = tokens.cached(f"cutter {self.path}", lambda: tokens.library(self.path))
        out: list[int] = []
        for k, part in enumerate(tokens._SPECIAL.split(text)):
            if k % 2:
                out.append(tokens.SPECIAL[part])
            else:
                for ids in self.encode_bodies([w for w, _ in tok.pre_tokenizer.pre_tokenize_str(tok.normalizer.normalize_str(part))]):
                    out += ids
        return out

    def decode(self, ids: list[int]) -> str:
        """As the library decodes a vocabulary without a decoder: entries joined by spaces."""
        return " ".join(map(self.text.__getitem__, ids))


def _worker(path: str | None) -> tuple[Merges, tokens.WordCache]:
    def make():
        m = Merges(path)
        return m, tokens.WordCache(m.encode)

    return tokens.cached(f"bpe {path}", make)


def encode(docs: DataFrame, *, text: str = "text", out: str = "ids", path: str | None = None) -> DataFrame:
    """``docs`` with the array column ``out`` of token ids."""
    ship(docs.sparkSession)
    at = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, cache = _worker(path)
        for b in batches:
            texts = b.column(at).to_pylist()
            for lo, hi in tokens.batches_of(texts, 1 << 21):
                flat, offs = cache(texts[lo:hi])
                ids = pa.ListArray.from_arrays(pa.array(offs.astype(np.int32)), pa.array(flat.astype(np.int32)))
                part = b.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([*part.columns, ids], names=[*b.schema.names, out])

    return docs.mapInArrow(run, ", ".join([*(f"`{n}` {t}" for n, t in docs.dtypes), f"`{out}` array<int>"]))


def decode(coded: DataFrame, *, ids: str = "ids", out: str = "decoded", path: str | None = None) -> DataFrame:
    """``coded`` with the string column ``out``: its ids decoded; null ids give null."""
    ship(coded.sparkSession)
    at = coded.columns.index(ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merges, _ = _worker(path)
        for b in batches:
            text = [None if x is None else merges.decode(x) for x in b.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(text, pa.string())], names=[*b.schema.names, out])

    return coded.mapInArrow(run, ", ".join([*(f"`{n}` {t}" for n, t in coded.dtypes), f"`{out}` string"]))


def digests(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", path: str | None = None) -> DataFrame:
    """For each row: id, n_tokens, digest of the decimal ids, digest of the decoded text.

    Encodes and decodes in one pass, so that neither ids nor decoded texts leave the worker.
    """
    ship(docs.sparkSession)
    sent = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merges, cache = _worker(path)
        decimal = [str(i) for i in range(merges.n)]
        for b in batches:
            for lo, hi in tokens.batches_of(texts := b.column(1).to_pylist(), 1 << 21):
                flat, offs = cache(texts[lo:hi])
                ids, at = flat.tolist(), offs.tolist()
                rows = [ids[s:e] for s, e in zip(at, at[1:])]
                coded = [hashlib.sha256(" ".join(map(decimal.__getitem__, r)).encode()).hexdigest() for r in rows]
                back = [hashlib.sha256(merges.decode(r).encode("utf-8")).hexdigest() for r in rows]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(np.diff(offs)), pa.array(coded, pa.string()), pa.array(back, pa.string())], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = dict(sent.dtypes)["doc_id"]
    return sent.mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
