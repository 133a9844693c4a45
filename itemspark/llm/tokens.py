"""Token ids of whole texts under the word-end BPE vocabulary, word by word.

Texts repeat their words. A batch of texts is cut at white space, its distinct chunks are looked up
in a bounded cache; unknown ones are cut into words as the vocabulary's own rules do it (no word
crosses white space), and each distinct word is encoded once while it stays in a second such cache.
Texts with characters
outside a plainly safe range (where Unicode tables of two libraries may disagree) go to the
tokenizers library whole. Null texts are empty.
"""

from __future__ import annotations

import os
import re
from collections.abc import Callable, Iterator
from itertools import chain, compress, repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from itemspark.llm import textbuf

#: Fixed values of the vocabulary file: its two special strings with their ids.
SPECIAL = {"<|startoftext|>": 49406, "<|endoftext|>": 49407}

_SPECIAL = re.compile("(" + "|".join(map(re.escape, SPECIAL)) + ")")
_UNSAFE = re.compile("[^\t\n\r\x20-\x7e\xa0-\xac\xae-İĲ-ňŊ-ſ–—‘-”•…€]")
_LETTER = "a-z\xaa\xb5\xba\xdf-\xf6\xf8-ſ"
_NUMBER = "0-9\xb2\xb3\xb9\xbc-\xbe"
_WORD = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTER}]+|[{_NUMBER}]|[^\\s{_LETTER}{_NUMBER}]+")
#: Words and line ends of many chunks at once.
_LINES = re.compile(_WORD.pattern + "|\n")
#: Ends the text of a word's last token, and of no other.
END = "</w>"

#: The lowest bytes of a number, by how many.
_BYTES = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)

#: Marks a text that the safe rules don't cover; it is handed to the encoder uncut.
WHOLE = "\x01"


def vocabulary(path: str | None = None) -> str:
    if path:
        return path
    from itemspark import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def library(path: str | None = None):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(vocabulary(path))
    tok.no_truncation()
    tok.no_padding()
    return tok


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte value in the vocabulary."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, spare = [], 256
    for b in range(256):
        out.append(chr(b) if b in plain else chr(spare))
        spare += b not in plain
    return out


def library_encoder(path: str | None = None) -> Callable[[list[str]], list[list[int]] | tuple[np.ndarray, np.ndarray]]:
    """Ids by the library: its BPE model on safely cut words, its whole chain on other texts.

    Words go to the model as one text, whose ids are told apart by their ends of words; the result is then
    all ids and their number for each word.
    """
    tok = library(path)
    from tokenizers import Tokenizer, pre_tokenizers

    model, symbol = tok.model, byte_symbols()
    bare = Tokenizer(model)
    bare.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
    points = np.array([ord(c) for c in symbol], "<u4")
    points[0x20] = 0x20
    vocab = tok.get_vocab()
    last = np.zeros(max(vocab.values()) + 1, bool)
    last[[i for t, i in vocab.items() if t.endswith(END)]] = True

    def ids(key: str) -> list[int]:
        if key in SPECIAL:
            return [SPECIAL[key]]
        if key.startswith(WHOLE):
            return tok.encode(key[1:], add_special_tokens=False).ids
        return [t.id for t in model.tokenize(key if key.isascii() else "".join([symbol[b] for b in key.encode("utf-8")]))]

    def encode(keys: list[str]) -> list[list[int]] | tuple[np.ndarray, np.ndarray]:
        text = " ".join(keys)
        if WHOLE not in text and SPECIAL.keys().isdisjoint(keys):
            if not text.isascii():
                text = points[np.frombuffer(text.encode("utf-8"), np.uint8)].tobytes().decode("utf-32-le")
            flat = np.array(bare.encode_batch_fast([text])[0].ids, np.uint16)
            ends = np.flatnonzero(last[flat]) + 1
            if len(ends) == len(keys) and (not len(flat) or ends[-1] == len(flat)):
                return flat, np.diff(ends, prepend=0)
        return [ids(k) for k in keys]

    return encode


def is_odd(text: str) -> bool:
    """The safe rules don't cover the text, or it holds a special string."""
    plain = text.isascii() and text.replace("\n", "").isprintable()
    return (not plain and bool(_UNSAFE.search(text))) or ("<|" in text and bool(_SPECIAL.search(text)))


def _gather(values: np.ndarray, start: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The stretches ``at`` of ``values`` (cut at ``start``) one after another, and their ends."""
    first = start.take(at)
    size = start.take(at + 1) - first
    ends = np.append(0, np.cumsum(size))
    # 32-bit places: a batch has far fewer ids
    place = np.repeat((first - ends[:-1]).astype(np.int32), size)
    place += np.arange(ends[-1], dtype=np.int32)
    return values.take(place), ends


def _flat(made: list[list[int]] | tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """All ids in one array, and their number for each key."""
    if isinstance(made, tuple):
        return made
    size = np.fromiter(map(len, made), np.int64, len(made))
    return np.fromiter(chain.from_iterable(made), np.uint16, int(size.sum())), size


class _Store:
    """Ids by key, one key's after another's, with the number of uses."""

    def __init__(self) -> None:
        self.at: dict[str, int] = {}
        self.ids = np.zeros(1 << 16, np.uint16)
        self.start = np.zeros(1, np.int64)
        self.uses = np.zeros(0, np.int64)

    def __len__(self) -> int:
        return len(self.uses)

    def add(self, keys: list[str], ids: np.ndarray, size: np.ndarray) -> None:
        self.at.update(zip(keys, range(len(self), len(self) + len(keys)), strict=True))
        self._append(ids, size)

    def _append(self, ids: np.ndarray, size: np.ndarray) -> None:
        used = int(self.start[-1])
        if used + len(ids) > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(max(len(self.ids), used + len(ids)), np.uint16)])
        self.ids[used : used + len(ids)] = ids
        self.start = np.concatenate([self.start, used + np.cumsum(size)])
        self.uses = np.concatenate([self.uses, np.zeros(len(size), np.int64)])

    def without_rare(self, most: int) -> _Store:
        """Only keys used more than once, if these are few enough."""
        out = type(self)()
        at = np.flatnonzero(self.uses > 1)
        if 2 * len(at) < most:
            out._take(self, at)
            ids, ends = _gather(self.ids, self.start, at)
            out._append(ids, np.diff(ends))
        return out

    def _take(self, other: _Store, at: np.ndarray) -> None:
        new = dict(zip(at.tolist(), range(len(at)), strict=True))
        self.at = {k: new[i] for k, i in other.at.items() if i in new}


class _Chunks(_Store):
    """A store whose keys of up to 16 bytes (none of them zero) are two numbers in a table of open addresses.

    Equal numbers are equal keys, so nothing rests on a hash; longer keys are in the dictionary.
    """

    def __init__(self) -> None:
        super().__init__()
        self.pair, self.long = np.zeros((2, 0), np.uint64), np.zeros(0, bool)
        self.slots = np.full(1 << 16, -1, np.int32)

    @staticmethod
    def numbers(keys: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Two numbers for each key, and which keys are longer."""
        data, offs = textbuf.layout(keys)
        padded = np.append(data, np.zeros(16, np.uint8))
        at, size = offs[:-1], np.diff(offs)
        eight = np.ndarray(len(padded) - 7, "<u8", padded, strides=(1,))
        first = eight[at] & _BYTES[np.minimum(size, 8)]
        second = eight[at + np.minimum(size, 8)] & _BYTES[np.clip(size - 8, 0, 8)]
        return np.stack([first, second]), size > 16

    def _slot(self, pair: np.ndarray) -> np.ndarray:
        return (textbuf.mix(pair[0] ^ textbuf.mix(pair[1])) & np.uint64(len(self.slots) - 1)).astype(np.int64)

    def find(self, keys: pa.Array) -> np.ndarray:
        """The place of each key, -1 of unknown ones."""
        pair, long = self.numbers(keys)
        out = np.full(len(keys), -1, np.int64)
        todo = np.flatnonzero(~long)
        slot = self._slot(pair[:, todo])
        while len(todo):
            at = self.slots[slot]
            same = (at >= 0) & (self.pair[0].take(at, mode="clip") == pair[0, todo]) & (self.pair[1].take(at, mode="clip") == pair[1, todo]) if len(self) else at >= 0
            out[todo[same]] = at[same]
            on = (at >= 0) & ~same
            todo, slot = todo[on], (slot[on] + 1) & (len(self.slots) - 1)
        rest = np.flatnonzero(long)
        if len(rest):
            out[rest] = [self.at.get(k, -1) for k in keys.take(pa.array(rest)).to_pylist()]
        return out

    def _enter(self, pair: np.ndarray, place: np.ndarray, long: np.ndarray) -> None:
        self.pair, self.long = np.concatenate([self.pair, pair], 1), np.append(self.long, long)
        n = len(self.long)
        if 2 * n > len(self.slots):
            self.slots = np.full(1 << (4 * n).bit_length(), -1, np.int32)
            place = np.arange(n)
        place = place[~self.long[place]]
        slot = self._slot(self.pair[:, place])
        while len(place):
            free = self.slots[slot] < 0
            self.slots[slot[free]] = place[free]
            on = self.slots[slot] != place
            place, slot = place[on], (slot[on] + 1) & (len(self.slots) - 1)

    def add(self, keys: list[str] | pa.Array, ids: np.ndarray, size: np.ndarray) -> None:
        """Unknown keys, each once."""
        if not isinstance(keys, pa.Array):
            keys = pa.array(keys, pa.large_string())
        pair, long = self.numbers(keys)
        place = np.arange(len(self), len(self) + len(keys))
        self.at.update(zip(keys.filter(pa.array(long)).to_pylist(), place[long].tolist(), strict=True))
        self._enter(pair, place, long)
        self._append(ids, size)

    def _take(self, other: _Store, at: np.ndarray) -> None:
        super()._take(other, at)
        self._enter(other.pair[:, at], np.arange(len(at)), other.long[at])


class WordCache:
    """Ids of chunks (stretches without white space) and of words seen so far.

    When there are more than ``most`` words or twice as many chunks, those met once are forgotten. Texts outside the
    safe range are encoded whole and not kept.
    """

    def __init__(self, encode: Callable[[list[str]], list[list[int]]], most: int = 300_000) -> None:
        self.encode, self.most = encode, most
        self.words, self.chunks = _Store(), _Chunks()

    def __call__(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in one array, and the texts' offsets in it."""
        if len(self.words) > self.most:
            self.words = self.words.without_rare(self.most)
        if len(self.chunks) > 2 * self.most:
            self.chunks = self.chunks.without_rare(2 * self.most)
        odd = [i for i, t in enumerate(texts) if t and is_odd(t)]
        apart = set(odd)
        # Arrow cuts at white space and numbers the distinct chunks of all texts
        lists = pc.ascii_split_whitespace(pa.array(["" if not t or i in apart else t.lower() for i, t in enumerate(texts)], pa.large_string()))
        coded = lists.flatten().dictionary_encode()
        chunk, ends = coded.indices.to_numpy(), lists.offsets.to_numpy()
        keys = coded.dictionary
        at = self.chunks.find(keys)
        new = np.flatnonzero(at < 0)
        if len(new):
            at[new] = len(self.chunks) + np.arange(len(new))
            self._learn(keys.take(pa.array(new)))
        self.chunks.uses += np.bincount(at, np.bincount(chunk, minlength=len(keys)), len(self.chunks.uses)).astype(np.int64)
        ids, start, place = self.chunks.ids, self.chunks.start, at[chunk]
        if odd:
            whole = self.encode([WHOLE + texts[i] for i in odd])
            added, size = _flat(whole)
            used = int(start[-1])
            place = np.insert(place, ends[odd], len(start) - 1 + np.arange(len(odd)))
            ids = np.concatenate([ids[:used], added])
            start = np.concatenate([start, used + np.cumsum(size)])
            ends = ends + np.append(0, np.cumsum(np.isin(np.arange(len(texts)), odd)))
        flat, chunk_ends = _gather(ids, start, place)
        return flat, chunk_ends[ends]

    def _learn(self, fresh: pa.Array) -> None:
        """Add chunks, of whose words the unknown ones are encoded once."""
        lines = pc.binary_join(pa.LargeListArray.from_arrays([0, len(fresh)], fresh), pa.scalar("\n", fresh.type))[0].as_py() + "\n"
        keys = _LINES.findall(lines)
        self.words.at["\n"] = -2
        at = np.fromiter(map(self.words.at.get, keys, repeat(-1)), np.int64, len(keys))
        word, new = at != -2, at == -1
        if new.any():
            missing = list(compress(keys, new.tolist()))
            words = list(dict.fromkeys(missing))
            self.words.add(words, *_flat(self.encode(words)))
            at[new] = np.fromiter(map(self.words.at.__getitem__, missing), np.int64, len(missing))
        at = at[word]
        self.words.uses += np.bincount(at, minlength=len(self.words.uses))
        ids, ends = _gather(self.words.ids, self.words.start, at)
        n_words = np.cumsum(word)[~word]
        self.chunks.add(fresh, ids, np.diff(ends[np.append(0, n_words)]))


def batches_of(texts: list[str | None], limit: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about ``limit`` characters (more repeat their words more), one text at least."""
    lo, size = 0, 0
    for i, t in enumerate(texts):
        n = len(t) if t else 0
        if size + n > limit and i > lo:
            yield lo, i
            lo, size = i, 0
        size += n
    if lo < len(texts):
        yield lo, len(texts)


_made: dict = {}


def cached(name: str, make: Callable):
    """One object of a kind in each Python worker."""
    if name not in _made:
        _made[name] = make()
    return _made[name]


def library_cache(path: str | None = None) -> WordCache:
    return cached(f"library {path}", lambda: WordCache(library_encoder(path)))
