"""Byte-level BPE ids of whole texts, with the ``tokenizers`` library behind a bounded memory of word pieces.

The pre-tokeniser of such a vocabulary never joins a character with a space that follows it, so a text can be cut before
every single space. Words are cut further where it always cuts too: between letters, digits and other signs of ASCII (not
next to an apostrophe), and around a line break that stands alone. Pieces repeat, hence most of them come from the memory.
The exceptions are runs of white space that reach over a cut before a space, and texts that hold a special token of the
vocabulary; these are encoded in one piece. The ids are those of ``encode(text, add_special_tokens=False)``.
"""

from __future__ import annotations

import json
import os
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: pieces and ids that the memory may hold before its older half goes, and the longest piece (in bytes) it keeps
MEMORY_PIECES, MEMORY_IDS, MEMORY_BYTES = 1_200_000, 8_000_000, 64
_WHITE = r"[\s\x0b\x1c-\x1f\x{85}\p{Z}]"
#: a run of white space that reaches over a cut before a single space, or two at the end of a text
_OVER_CUT = f"{_WHITE} {_WHITE}|{_WHITE}{_WHITE}\\z"
#: pieces that can't stand in one line with others
_ALONE = f"^{_WHITE}.*{_WHITE}|{_WHITE}\\z|^[^ ]*{_WHITE}|^\\z"
_LINE = 4096
#: kinds of bytes between which a word is cut: letters, digits, other signs, line breaks; 0 for all others
_KIND = np.zeros(256, np.uint8)
_KIND[33:127] = 3
_KIND[[*range(65, 91), *range(97, 123)]] = 1
_KIND[48:58] = 2
_KIND[39], _KIND[10] = 0, 4


def default_vocabulary() -> str:
    from graphkw import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Encoder:
    """Ids of texts as uint16 (uint32 for larger vocabularies); a null text counts as empty."""

    def __init__(self, path: str, memory: int = MEMORY_PIECES):
        self.memory = memory
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self._tokenizer = Tokenizer.from_file(path)
        self._tokenizer.no_truncation()
        self._tokenizer.no_padding()
        with open(path, encoding="utf-8") as f:
            plan = json.load(f)
        before = plan.get("pre_tokenizer") or {}
        if before.get("type") != "ByteLevel" or not before.get("use_regex", True) or before.get("add_prefix_space") or plan.get("normalizer"):
            raise ValueError(f"{path}: not a byte-level vocabulary with the usual cuts")
        self._whole = "|".join([_OVER_CUT, *(re.escape(t["content"]) for t in plan.get("added_tokens", []))])
        self.size = self._tokenizer.get_vocab_size()
        self.dtype = np.dtype("<u2" if self.size <= 1 << 16 else "<u4")
        #: of each id, the bytes that it stands for (in such a vocabulary a character of an entry is a byte)
        self._bytes_of = np.zeros(self.size, np.int64)
        for entry, i in self._tokenizer.get_vocab().items():
            self._bytes_of[i] = len(entry)
        #: the memory: pieces, and for each where its ids start in the pool and how many they are
        self._known = pa.array([], pa.string())
        self._starts, self._sizes = np.zeros(0, np.int64), np.zeros(0, np.int64)
        self._pool = np.zeros(0, self.dtype)

    def _raw(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, self.dtype) for e in self._tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _fresh(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(all ids, ids per piece): many pieces to one call, each on a line of its own, and told apart again by their bytes."""
        alone = pc.match_substring_regex(pieces, _ALONE).to_numpy(zero_copy_only=False)
        order = np.argsort(alone, kind="stable")
        pieces, plain = pieces.take(pa.array(order)), int((~alone).sum())
        pools, sizes = [], []
        for a in range(0, plain, _LINE):
            some = pieces.slice(a, min(_LINE, plain - a))
            text = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(some)], pa.int32()), some), "\n")[0].as_py()
            ids = self._raw([text + "\n"])[0]
            ends = np.cumsum(self._bytes_of[ids])
            breaks = np.cumsum(pc.binary_length(some).to_numpy().astype(np.int64) + 1)  # each piece and its line break
            at, before = np.searchsorted(ends, breaks), np.searchsorted(ends, breaks - 1)
            if at[-1] == len(ids) - 1 and (ends[at] == breaks).all() and (ends[before] == breaks - 1).all() and (at == before + 1).all():
                kept = np.ones(len(ids), bool)
                kept[at] = False
                pools.append(ids[kept])
                sizes.append(np.diff(at, prepend=-1) - 1)
            else:
                raw = self._raw(some.to_pylist())
                pools += raw
                sizes.append(np.array([len(r) for r in raw], np.int64))
        raw = self._raw(pieces.slice(plain).to_pylist())
        size = np.concatenate([*sizes, np.array([len(r) for r in raw], np.int64)]).astype(np.int64)
        pool = np.concatenate([np.zeros(0, self.dtype), *pools, *raw])
        if not alone.any():
            return pool, size
        back = np.empty(len(order), np.int64)
        back[order] = np.arange(len(order))
        return _gather(pool, (np.cumsum(size) - size)[back], size[back]), size[back]

    def _remembered(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(pool, starts, sizes): where the ids of each (different) piece stand; new pieces enter the memory."""
        if len(self._known) > self.memory or len(self._pool) > MEMORY_IDS:
            half = len(self._known) // 2
            first = int(self._starts[half]) if half < len(self._starts) else 0
            self._known, self._pool = pa.concat_arrays([self._known.slice(half)]), self._pool[first:].copy()
            self._starts, self._sizes = self._starts[half:] - first, self._sizes[half:]
        place = pc.index_in(pieces, value_set=self._known)
        unknown = place.is_null()
        new = pieces.filter(unknown)
        ids, size = self._fresh(new)
        pool = np.concatenate((self._pool, ids))
        begin = len(self._pool) + np.cumsum(size) - size
        starts, sizes = np.empty(len(pieces), np.int64), np.empty(len(pieces), np.int64)
        mask = unknown.to_numpy(zero_copy_only=False)
        at = place.fill_null(0).to_numpy()[~mask]
        starts[~mask], sizes[~mask] = self._starts[at], self._sizes[at]
        starts[mask], sizes[mask] = begin, size
        short = pc.less_equal(pc.binary_length(new), MEMORY_BYTES).to_numpy(zero_copy_only=False)
        self._known = pa.concat_arrays([self._known, new.filter(pa.array(short))])
        self._starts, self._sizes = np.concatenate((self._starts, begin[short])), np.concatenate((self._sizes, size[short]))
        self._pool = pool
        return pool, starts, sizes

    def _words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(all ids, ids per word) of words, each with the space before it if it has one."""
        bounds, pieces = cut(words)
        coded = pieces.dictionary_encode()
        pool, starts, sizes = self._remembered(coded.dictionary)
        index = coded.indices.to_numpy()
        each = sizes[index]
        ends = np.concatenate(([0], np.cumsum(each)))
        return _gather(pool, starts[index], each), np.diff(ends[bounds])

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts one after the other, and the offsets of each text in them (one more than texts)."""
        if not len(texts):
            return np.zeros(0, self.dtype), np.zeros(1, np.int64)
        texts = pc.fill_null(texts, "")
        whole = np.flatnonzero(pc.match_substring_regex(texts, self._whole).to_numpy(zero_copy_only=False))
        alone: list[str] = []
        if len(whole):
            alone = texts.take(pa.array(whole)).to_pylist()
            mask = np.zeros(len(texts), bool)
            mask[whole] = True
            texts = pc.if_else(pa.array(mask), "", texts)
        parts = pc.split_pattern(texts, " ")
        values, bounds = parts.flatten(), parts.offsets.to_numpy()
        bounds = bounds - bounds[0]
        coded = values.dictionary_encode()
        heads = values.take(pa.array(bounds[:-1])).dictionary_encode()  # no space before the first word of a text
        index = coded.indices.to_numpy().copy()
        index[bounds[:-1]] = len(coded.dictionary) + heads.indices.to_numpy()
        words = pa.concat_arrays([pc.binary_join_element_wise(" ", coded.dictionary, ""), heads.dictionary])
        del parts, values, coded, heads
        pool, sizes = self._words(words)
        if len(whole):
            index[bounds[whole]] = len(sizes) + np.arange(len(whole))
            raw = [self._raw([text])[0] for text in alone]
            pool, sizes = np.concatenate((pool, *raw)), np.concatenate((sizes, [len(r) for r in raw]))
        each = sizes[index]
        ends = np.concatenate(([0], np.cumsum(each)))
        return _gather(pool, (np.cumsum(sizes) - sizes)[index], each), ends[bounds]


def _gather(pool: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The runs of ``pool`` with these starts and sizes, one after the other."""
    ends = np.cumsum(sizes)
    total = int(ends[-1]) if len(ends) else 0
    narrow = np.int32 if max(len(pool), total) < 1 << 31 else np.int64
    at = np.repeat((starts - (ends - sizes)).astype(narrow), sizes)
    at += np.arange(total, dtype=narrow)
    return pool[at]


def cut(words: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """(bounds, pieces): the pieces of all words, and where each word's pieces begin (one more than words)."""
    words = pa.concat_arrays([words])
    n = len(words)
    at = np.frombuffer(words.buffers()[1], np.int32, n + 1, 4 * words.offset).astype(np.int64)
    data = np.frombuffer(words.buffers()[2], np.uint8) if words.buffers()[2] is not None else np.zeros(0, np.uint8)
    data, at = data[at[0] : at[-1]], at - at[0]
    kind = _KIND[data]
    flag = np.zeros(len(data) + 1, bool)
    if len(data) > 1:
        a, b = kind[:-1], kind[1:]
        inner = (a != b) & (a > 0) & (b > 0)
        inner[0] &= a[0] != 4
        inner[1:] &= (a[1:] != 4) | ((kind[:-2] > 0) & (kind[:-2] < 4))  # after a line break only where it stands alone
        flag[1:-1] = inner
    flag[at] = True
    flag[-1] = False
    first = np.flatnonzero(flag)
    offsets = np.append(first, len(data)).astype(np.int32)
    pieces = pa.StringArray.from_buffers(len(first), pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(data)))
    return np.searchsorted(first, at), pieces


_encoders: dict[str, Encoder] = {}


def encoder(path: str, memory: int = MEMORY_PIECES) -> Encoder:
    """One encoder per Python worker and vocabulary; ``memory`` is how many pieces it may keep from now on."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    _encoders[path].memory = memory
    return _encoders[path]
