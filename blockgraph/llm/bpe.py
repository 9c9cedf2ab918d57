"""Byte-level BPE ids from a public vocabulary file, each distinct piece encoded once per worker.

A text's ids are those of the ``tokenizers`` library without special tokens.  Its pre-tokeniser
cuts a text by character class, so the ids of a text are the ids of its pieces in order.  Texts
are cut here with numpy over code points; each distinct piece is looked up in a cache by a hash,
compared character by character, and only unseen pieces go to the library.  Texts outside what the fast cut covers (characters beyond the tables
below, or the literal spelling of a special token) go to the library whole.
"""

from __future__ import annotations

import json
import os
import unicodedata

import numpy as np
import pyarrow as pa

from blockgraph.llm import text as T

_SPACE, _LETTER, _DIGIT, _OTHER, _RARE = 0, 1, 2, 3, 4
_LIMIT = 0x250  # Latin blocks; plus general punctuation and currency signs below
_EXTRA = range(0x2010, 0x2028)
#: characters that are cut at once: their arrays stay in a core's cache
GROUP = 1 << 18


def _classes() -> np.ndarray:
    table = np.full(0x110000, _RARE, dtype=np.uint8)
    for c in [*range(_LIMIT), *_EXTRA, *range(0x2030, 0x205F), *range(0x20A0, 0x20C0)]:
        kind = unicodedata.category(chr(c))
        table[c] = _SPACE if chr(c).isspace() and c not in range(0x1C, 0x20) else _LETTER if kind[0] == "L" else _DIGIT if kind[0] == "N" else _RARE if kind == "Cn" else _OTHER
    return table


def _unicode_to_byte() -> dict[str, int]:
    """The printable stand-ins that byte-level vocabularies use for raw bytes."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table = {chr(b): b for b in plain}
    spare = 256
    for b in range(256):
        if b not in plain:
            table[chr(spare)] = b
            spare += 1
    return table


class Encoder:
    """ids of texts; ``path`` is the vocabulary file in the tokenizers library's format."""

    most_cached = 1_000_000
    most_characters = 1 << 25
    quick_bits = 21

    def __init__(self, path: str) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.special = [t["content"] for t in spec.get("added_tokens", [])]
        back = {b: c for c, b in _unicode_to_byte().items()}
        self.stand_in = {b: back[b] for b in range(256)}
        self.kind = _classes()
        self.code = T.stream(31, 0x110000)
        self.reset()

    def reset(self) -> None:
        self.quick = np.full(1 << self.quick_bits, -1, dtype=np.int32)  # the leading bits of a hash to a place
        self.pieces = self.held = self.spelt = 0  # how much of the tables below is in use: pieces, ids, characters
        self.key_at = np.zeros(0, np.uint64)  # hash by place
        self.keys = np.zeros(0, np.uint64)  # sorted hashes of the pieces that the direct table has no room for
        self.slot = np.zeros(0, np.int32)  # their places in the tables below
        self.at, self.size, self.pool = np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0, np.uint32)
        self.char_at, self.char_size, self.chars = np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0, np.uint32)

    def _put(self, name: str, used: int, values: np.ndarray) -> None:
        """Write behind the used part of a table; a full one doubles, so that a new piece does not copy the old ones."""
        table, end = getattr(self, name), used + len(values)
        if end > len(table):
            larger = np.zeros(max(end, 2 * len(table)), table.dtype)
            larger[:used] = table[:used]
            setattr(self, name, table := larger)
        table[used:end] = values

    def _starts(self, points: np.ndarray, bounds: np.ndarray, kind: np.ndarray) -> np.ndarray:
        """Where pieces begin; bounds: text offsets in code points; kind: classes of the points."""
        n = len(points)
        edge = np.zeros(n + 1, dtype=bool)
        edge[bounds] = True
        begin = edge[:n].copy()
        fresh = np.empty(n, dtype=bool)  # another class than before, or a new text
        fresh[0] = True
        fresh[1:] = kind[1:] != kind[:-1]
        fresh |= edge[:n]
        space = kind == _SPACE
        # a run of white space before other text gives its last character a piece of its own ...
        ends_run = np.zeros(n, dtype=bool)
        ends_run[:-1] = space[:-1] & ~space[1:] & ~edge[1:n]
        begin |= fresh & space
        begin |= ends_run
        # ... which the run after it joins if it is a plain blank
        follows_blank = np.zeros(n, dtype=bool)
        follows_blank[1:] = ends_run[:-1] & (points[:-1] == 0x20)
        begin |= fresh & ~space & ~follows_blank
        # contractions: an apostrophe that begins a piece, alone, before these letters
        quote = np.flatnonzero((points == 0x27) & begin)
        quote = quote[quote + 1 < n]
        quote = quote[(kind[quote + 1] == _LETTER) & ~edge[quote + 1]]
        if len(quote):
            one = points[quote + 1]
            two = np.where((quote + 2 < n), points[np.minimum(quote + 2, n - 1)], 0)
            two = np.where(edge[np.minimum(quote + 2, n)], 0, two)
            short = np.isin(one, [ord(c) for c in "stmd"])
            long = ((one == ord("r")) & (two == ord("e"))) | ((one == ord("v")) & (two == ord("e"))) | ((one == ord("l")) & (two == ord("l")))
            for where, width in ((quote[short], 2), (quote[long], 3)):
                begin[where + 1] = False
                after = where + width
                after = after[after < n]
                begin[after[kind[after] == _LETTER]] = True
        return np.flatnonzero(begin)

    def _insert_quick(self, keys: np.ndarray, slot: np.ndarray) -> np.ndarray:
        """Put pieces into the direct table where their place is free; true for those that found none."""
        place = (keys >> np.uint64(64 - self.quick_bits)).astype(np.int64)
        free = self.quick[place] < 0
        self.quick[place[free][::-1]] = slot[free][::-1]
        return self.quick[place] != slot

    def _lookup(self, keys: np.ndarray, starts: np.ndarray, ends: np.ndarray, points: np.ndarray, whole: str) -> np.ndarray:
        """Table places of distinct hashes that the direct table lacks; the library encodes unseen pieces."""
        spot = np.searchsorted(self.keys, keys)
        spot[spot == len(self.keys)] = 0
        known = self.keys[spot] == keys if len(self.keys) else np.zeros(len(keys), bool)
        out = np.empty(len(keys), dtype=np.int32)
        out[known] = self.slot[spot[known]]
        new = np.flatnonzero(~known)
        if len(new):
            merge = self.library.model.tokenize  # a piece is past the pre-tokeniser
            wide = ends[new] - starts[new]
            chars = points[np.repeat(starts[new] - np.cumsum(wide) + wide, wide) + np.arange(int(wide.sum()))]
            # the bytes of all new pieces in stand-ins, and where each piece ends
            spelling = "".join([whole[s:e] for s, e in zip(starts[new].tolist(), ends[new].tolist(), strict=True)]).encode().decode("latin-1").translate(self.stand_in)
            stops = np.cumsum(1 + (chars >= 0x80) + (chars >= 0x800) + (chars >= 0x10000), dtype=np.int64)[np.cumsum(wide) - 1].tolist()
            ids = [[t.id for t in merge(spelling[s:e])] for s, e in zip([0, *stops[:-1]], stops, strict=True)]
            size = np.array([len(x) for x in ids], dtype=np.int64)
            slot = (self.pieces + np.arange(len(new))).astype(np.int32)
            self._put("at", self.pieces, self.held + np.cumsum(size) - size), self._put("char_at", self.pieces, self.spelt + np.cumsum(wide) - wide)
            self._put("size", self.pieces, size), self._put("char_size", self.pieces, wide), self._put("key_at", self.pieces, keys[new])
            self._put("pool", self.held, np.array([y for x in ids for y in x], dtype=np.uint32)), self._put("chars", self.spelt, chars)
            self.pieces, self.held, self.spelt = self.pieces + len(new), self.held + int(size.sum()), self.spelt + len(chars)
            out[new] = slot
            left = np.flatnonzero(self._insert_quick(keys[new], slot))
            left = left[np.argsort(keys[new][left], kind="stable")]
            where = np.searchsorted(self.keys, keys[new][left])
            self.keys, self.slot = np.insert(self.keys, where, keys[new][left]), np.insert(self.slot, where, slot[left])
        return out

    def _fast(self, points: np.ndarray, at: np.ndarray, kind: np.ndarray, bounds: np.ndarray, whole: str, count_only: bool) -> tuple[np.ndarray, np.ndarray] | None:
        """ids of all texts in a row (none if only counted) and offsets of the texts; None if two pieces share a hash.

        at: the points in the type that indexes arrays.
        """
        n = len(points)
        if not n:
            return np.zeros(0, np.uint32), np.zeros(len(bounds), np.int64)
        starts = self._starts(points, bounds, kind)
        ends = np.append(starts[1:], n)
        up, down = T._Powers.upto(n)
        total = np.empty(n + 1, dtype=np.uint64)
        total[0] = 0
        np.multiply(self.code[at], up, out=total[1:])
        np.cumsum(total[1:], out=total[1:])
        keys = T.mix((total[ends] - total[starts]) * down[starts])
        if self.pieces > self.most_cached or self.spelt > self.most_characters:
            self.reset()
        slot = self.quick[(keys >> np.uint64(64 - self.quick_bits)).astype(np.int64)]
        away = np.flatnonzero((slot < 0) | (self.key_at[slot] != keys)) if self.pieces else np.arange(len(keys))
        if len(away):
            coded = pa.array(keys[away]).dictionary_encode()
            distinct, back = coded.dictionary.to_numpy(), coded.indices.to_numpy()
            first = np.empty(len(distinct), dtype=np.int64)
            first[back[::-1]] = away[::-1]
            slot[away] = self._lookup(distinct, starts[first], ends[first], points, whole)[back]
        # every piece is compared with its cached spelling
        width = ends - starts
        if not np.array_equal(self.char_size[slot], width):
            return None
        if not np.array_equal(self.chars[np.repeat(self.char_at[slot] - starts, width) + np.arange(n)], points):
            return None
        count = self.size[slot]
        offsets = np.concatenate([[0], np.cumsum(count)])
        if count_only:
            return self.pool[:0], offsets[np.searchsorted(starts, bounds)]
        source = np.repeat(self.at[slot] - offsets[:-1], count) + np.arange(int(offsets[-1]))
        return self.pool[source], offsets[np.searchsorted(starts, bounds)]

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """ids of each text, as 32-bit unsigned integers."""
        out: list[np.ndarray] = [np.zeros(0, np.uint32)] * len(texts)
        self._each(texts, out, np.zeros(len(texts), np.int64), False)
        return out

    def lengths(self, texts: list[str]) -> np.ndarray:
        """How many ids each text has."""
        size = np.zeros(len(texts), np.int64)
        self._each(texts, [], size, True)
        return size

    def _each(self, texts: list[str], out: list[np.ndarray], size_of: np.ndarray, count_only: bool) -> None:
        def slowly(i: int) -> None:
            ids = self.library.encode(texts[i], add_special_tokens=False).ids
            size_of[i] = len(ids)
            if not count_only:
                out[i] = np.array(ids, dtype=np.uint32)

        def flush(group: list[int]) -> None:
            size = np.array([len(texts[i]) for i in group], dtype=np.int64)
            whole = "".join([texts[i] for i in group])
            points = np.frombuffer(whole.encode("utf-32-le"), dtype="<u4")
            bounds = np.concatenate([[0], np.cumsum(size)])
            at = points.astype(np.intp)
            kind = self.kind[at]
            rare = np.flatnonzero(kind == _RARE)
            if len(rare):
                odd = set(np.unique(np.searchsorted(bounds, rare, side="right") - 1).tolist())
                for k in odd:
                    slowly(group[k])
                if len(odd) < len(group):
                    flush([i for k, i in enumerate(group) if k not in odd])
                return
            done = self._fast(points, at, kind, bounds, whole, count_only)
            if done is None:
                for i in group:
                    slowly(i)
                return
            ids, offsets = done
            size_of[group] = np.diff(offsets)
            if not count_only:
                for k, i in enumerate(group):
                    out[i] = ids[offsets[k] : offsets[k + 1]]

        group: list[int] = []
        held = 0
        for i, t in enumerate(texts):
            if not t:
                continue
            if len(t) > 4 * T.SLICE or any(s in t for s in self.special):
                slowly(i)
                continue
            group.append(i)
            held += len(t)
            if held > GROUP:
                flush(group)
                group, held = [], 0
        if group:
            flush(group)


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One encoder per worker process and vocabulary; its cache is bounded."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def count_column(column: pa.Array, path: str) -> np.ndarray:
    return encoder(path).lengths([t or "" for t in column.to_pylist()])


def encode_column(column: pa.Array, path: str) -> list[np.ndarray]:
    return encoder(path).encode([t or "" for t in column.to_pylist()])
