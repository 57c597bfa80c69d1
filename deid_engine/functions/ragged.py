"""Tokens and hashed features of a batch of texts at once, in the workers, without a string per token.

`batch_tokens` finds the tokens that `text.tokens` finds, and `HashedFeatures` gives the numbers that
`FeatureRegistry.hashed` gives: word features are made once a distinct word of the batch, the pair once a distinct pair,
and every token refers to them. Texts without any repeated word cost one word entry a token.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SPACE, LETTER, DIGIT, OTHER, UNSEEN = range(5)
_KIND = np.full(0x110000, UNSEEN, np.uint8)
_KIND[:128] = OTHER
_KIND[[9, 10, 11, 12, 13, 32]] = SPACE
_KIND[48:58] = DIGIT
_KIND[65:91] = _KIND[97:123] = LETTER

#: Features of a word alone, and those of a word beside the token: how many places from it.
WORDS = ("word", "caps", "special", "is_number", "shape", "prefix2", "suffix2", "length")
BESIDE = {"prev_word": -1, "next_word": 1, "prev2": -2, "next2": 2}


def plain(texts: pa.Array) -> pa.Array:
    """Strings without nulls (empty instead); bytes that are no UTF-8 become the replacement character."""
    out = pc.fill_null(texts.cast(pa.string(), safe=False), "")
    try:
        out.validate(full=True)
    except pa.ArrowInvalid:
        out = pa.array([x.decode("utf-8", "replace") for x in out.cast(pa.binary()).to_pylist()], pa.string())
    return out


def flat(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets (from 0) and bytes of strings without nulls."""
    off = np.frombuffer(texts.buffers()[1], np.int32, len(texts) + 1, 4 * texts.offset).astype(np.int64) if len(texts) else np.zeros(1, np.int64)
    data = texts.buffers()[2] if len(texts) else None
    return off - off[0], np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)


def kinds(points: np.ndarray) -> np.ndarray:
    out = _KIND[points]
    if (out == UNSEEN).any():
        for p in np.unique(points[out == UNSEEN]).tolist():
            _KIND[p] = LETTER if unicodedata.category(chr(p))[0] == "L" else OTHER
        out = _KIND[points]
    return out


def lower(words: pa.Array) -> pa.Array:
    if not len(words) or (flat(words)[1] < 128).all():
        return pc.ascii_lower(words)
    return pa.array([w.lower() for w in words.to_pylist()], pa.string())


@dataclass
class Tokens:
    """Tokens of texts: off (where each text's begin), start and stop in code points, and as bytes of data; word: the
    token's number among the distinct words."""

    off: np.ndarray
    start: np.ndarray
    stop: np.ndarray
    first: np.ndarray
    last: np.ndarray
    data: np.ndarray
    word: np.ndarray
    words: pa.Array


def batch_tokens(texts: pa.Array) -> Tokens:
    texts = plain(texts)
    rows, data = flat(texts)
    ascii_only = not len(data) or data.max() < 128
    if ascii_only:
        kind, at = _KIND[data], np.arange(len(data) + 1)
        chars = rows
    else:
        kind = kinds(np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32))
        at = np.append(np.flatnonzero((data & 0xC0) != 0x80), len(data))
        chars = np.searchsorted(at, rows)
    edge = np.ones(len(kind) + 1, bool)
    edge[1:-1] = (kind[1:] != kind[:-1]) | (kind[1:] == OTHER)
    edge[chars] = True
    shown = kind != SPACE
    begin, end = np.flatnonzero(shown & edge[:-1]), np.flatnonzero(shown & edge[1:]) + 1
    off = np.searchsorted(begin, chars)
    base = np.repeat(chars[:-1], np.diff(off))
    first, last = at[begin], at[end]
    used = data[shown] if ascii_only else data[np.repeat(shown, np.diff(at))]
    sizes = np.zeros(len(begin) + 1, np.int32)
    np.cumsum(last - first, out=sizes[1:])
    coded = pa.StringArray.from_buffers(len(begin), pa.py_buffer(sizes), pa.py_buffer(used)).dictionary_encode()
    return Tokens(off, begin - base, end - base, first, last, data, coded.indices.to_numpy().astype(np.int64), coded.dictionary)


def cut_out(data: np.ndarray, first: np.ndarray, last: np.ndarray) -> pa.Array:
    """The strings data[first:last]."""
    size = last - first
    off = np.zeros(len(first) + 1, np.int64)
    np.cumsum(size, out=off[1:])
    at = np.arange(off[-1]) + np.repeat(first - off[:-1], size)
    return pa.StringArray.from_buffers(len(first), pa.py_buffer(off.astype(np.int32)), pa.py_buffer(data[at]))


# ---- hashes of many strings --------------------------------------------------------------------------------------


def by_length(strings: pa.Array, one: Callable[[np.ndarray], np.ndarray], kind: type) -> np.ndarray:
    """one(bytes of equally long strings, a row each) for all strings."""
    off, data = flat(strings)
    size = np.diff(off)
    order = np.argsort(size, kind="stable")
    out = np.zeros(len(size), kind)
    cuts = np.flatnonzero(np.diff(size[order])) + 1
    for part in np.split(order, cuts):
        if len(part):
            out[part] = one(data[off[part][:, None] + np.arange(size[part[0]])])
    return out


_P = [np.uint64(p) for p in (0, 0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5)]


def _turn(x: np.ndarray, by: int) -> np.ndarray:
    bits = x.dtype.type(x.dtype.itemsize * 8 - by)
    return (x << x.dtype.type(by)) | (x >> bits)


def xxhash64(rows: np.ndarray, seed: int = 42) -> np.ndarray:
    """Spark's xxhash64 of each row of bytes, unsigned."""
    n, size = rows.shape
    s, at = np.uint64(seed), 0
    rows = np.ascontiguousarray(rows)
    whole = np.ascontiguousarray(rows[:, : size // 8 * 8]).view("<u8") if size >= 8 else np.zeros((n, 0), np.uint64)
    with np.errstate(over="ignore"):
        step = lambda v, x: _turn(v + x * _P[2], 31) * _P[1]
        if size >= 32:
            v = [np.full(n, x, np.uint64) for x in (s + _P[1] + _P[2], s + _P[2], s, s - _P[1])]
            while at + 4 <= size // 8 and (at + 4) * 8 <= size:
                v = [step(v[k], whole[:, at + k]) for k in range(4)]
                at += 4
            h = _turn(v[0], 1) + _turn(v[1], 7) + _turn(v[2], 12) + _turn(v[3], 18)
            for x in v:
                h = (h ^ step(np.zeros(n, np.uint64), x)) * _P[1] + _P[4]
        else:
            h = np.full(n, s + _P[5], np.uint64)
        h = h + np.uint64(size)
        for k in range(at, size // 8):
            h = _turn(h ^ step(np.zeros(n, np.uint64), whole[:, k]), 27) * _P[1] + _P[4]
        at = size // 8 * 8
        if size - at >= 4:
            h = _turn(h ^ (np.ascontiguousarray(rows[:, at : at + 4]).view("<u4")[:, 0].astype(np.uint64) * _P[1]), 23) * _P[2] + _P[3]
            at += 4
        for k in range(at, size):
            h = _turn(h ^ (rows[:, k].astype(np.uint64) * _P[5]), 11) * _P[1]
        h = (h ^ (h >> np.uint64(33))) * _P[2]
        h = (h ^ (h >> np.uint64(29))) * _P[3]
        return h ^ (h >> np.uint64(32))


def murmur3(rows: np.ndarray, seed: int = 42) -> np.ndarray:
    """The 32-bit hash that HashingTF takes of each row of bytes, unsigned."""
    n, size = rows.shape
    u = np.uint32
    h = np.full(n, seed, u)
    with np.errstate(over="ignore"):
        mixed = lambda k: _turn(k * u(0xCC9E2D51), 15) * u(0x1B873593)
        if size >= 4:
            whole = np.ascontiguousarray(rows[:, : size // 4 * 4]).view("<u4")
            for k in range(size // 4):
                h = _turn(h ^ mixed(whole[:, k]), 13) * u(5) + u(0xE6546B64)
        rest = np.zeros(n, u)
        for j, k in enumerate(range(size // 4 * 4, size)):
            rest ^= rows[:, k].astype(u) << u(8 * j)
        h = h ^ mixed(rest) ^ u(size)
        h = (h ^ (h >> u(16))) * u(0x85EBCA6B)
        h = (h ^ (h >> u(13))) * u(0xC2B2AE35)
        return h ^ (h >> u(16))


# ---- features ----------------------------------------------------------------------------------------------------


def word_values(words: pa.Array, low: pa.Array) -> dict[str, Callable[[], pa.Array]]:
    has = lambda p: pc.match_substring_regex(words, p)
    text = lambda flags: pc.if_else(flags, "true", "false")

    def shape() -> pa.Array:
        out = words
        for pattern, new in ((r"\p{Lu}", "A"), (r"\p{Ll}", "a"), ("[0-9]", "0")):
            out = pc.replace_substring_regex(out, pattern, new)
        return out

    return {
        "word": lambda: low,
        "caps": lambda: pc.if_else(has(r"^\p{Lu}{2,}$"), "all", pc.if_else(has(r"^\p{Lu}"), "initial", pc.if_else(has(r"\p{Lu}"), "mixed", "none"))),
        "special": lambda: text(has(r"[^\p{L}\p{N}]")),
        "is_number": lambda: text(has("^[0-9]+$")),
        "shape": shape,
        "prefix2": lambda: pc.utf8_slice_codeunits(low, 0, 2),
        "suffix2": lambda: pc.utf8_slice_codeunits(low, -2),
        "length": lambda: pc.min_element_wise(pc.utf8_length(words), pa.scalar(9, pa.int32())).cast(pa.string()),
    }


class HashedFeatures:
    """Of each feature in `names`, a table of hashes below 1 << bits, and where a token finds its own in it.

    known: (text of the batch, label, value) of what is known of the texts' entities, for the feature `linked`.
    """

    def __init__(self, tokens: Tokens, names: list[str], bits: int, known: tuple[np.ndarray, pa.Array, pa.Array] | None = None, hashes: Callable[[np.ndarray], np.ndarray] = xxhash64, kind: type = np.uint64):
        self.tokens, self.names = tokens, names
        n, count = len(tokens.words), len(tokens.word)
        low = lower(tokens.words)
        code = lambda name, values: (by_length(pc.binary_join_element_wise(pa.scalar(f"{name}="), values, ""), hashes, kind) & kind((1 << bits) - 1)).astype(np.int64)
        made = word_values(tokens.words, low)
        ends = pa.concat_arrays([low, pa.array(["<s>", "</s>"], pa.string())])
        size = np.diff(tokens.off)
        pos, left = np.arange(count) - np.repeat(tokens.off[:-1], size), np.repeat(tokens.off[1:], size) - np.arange(count)
        self.tables: dict[str, np.ndarray] = {}
        self.at: dict[str, np.ndarray] = {}
        for name in names:
            if name in made:
                self.tables[name], self.at[name] = code(name, made[name]()), tokens.word
            elif name in BESIDE:
                self.tables[name], self.at[name] = code(name, ends), self._beside(BESIDE[name], pos, left, n)
            elif name == "pair":
                both = pa.array(self._beside(-1, pos, left, n) * (n + 2) + tokens.word).dictionary_encode()
                one = both.dictionary.to_numpy()
                pairs = pc.binary_join_element_wise(ends.take(pa.array(one // (n + 2))), ends.take(pa.array(one % (n + 2))), "_")
                self.tables[name], self.at[name] = code(name, pairs), both.indices.to_numpy().astype(np.int64)
            elif name == "linked":
                self.tables[name], self.at[name] = self._linked(low, known, code)
            else:
                raise KeyError(name)

    def _beside(self, far: int, pos: np.ndarray, left: np.ndarray, n: int) -> np.ndarray:
        word = self.tokens.word
        out = np.full(len(word), n if far < 0 else n + 1)
        on = np.flatnonzero(pos + far >= 0 if far < 0 else left > far)
        out[on] = word[on + far]
        return out

    def _linked(self, low: pa.Array, known: tuple[np.ndarray, pa.Array, pa.Array] | None, code: Callable) -> tuple[np.ndarray, np.ndarray]:
        """The least label among the known values that have the token as a word."""
        row, label, value = known if known is not None else (np.zeros(0, np.int64), pa.array([], pa.string()), pa.array([], pa.string()))
        labels = pa.array(sorted(set(label.to_pylist()) - {None}), pa.string())
        none = len(labels)
        table = code("linked", pa.concat_arrays([labels, pa.array(["none"])]))
        its = batch_tokens(lower(plain(value)))
        every = pa.concat_arrays([low, lower(its.words)]).dictionary_encode().indices.to_numpy().astype(np.int64)
        mine, theirs, many = every[: len(low)], every[len(low) :], len(every) + 1
        rank = pc.index_in(label, labels).to_numpy(zero_copy_only=False)
        each = np.repeat(np.arange(len(value)), np.diff(its.off))
        named = ~np.isnan(rank[each].astype(float))
        keys = (row[each] * many + theirs[its.word])[named]
        ranks = rank[each][named].astype(np.int64)
        order = np.lexsort((ranks, keys))
        keys, ranks = keys[order], ranks[order]
        wanted = np.repeat(np.arange(len(self.tokens.off) - 1), np.diff(self.tokens.off)) * many + mine[self.tokens.word]
        at = np.searchsorted(keys, wanted)
        hit = at < len(keys)
        hit[hit] = keys[at[hit]] == wanted[hit]
        out = np.full(len(wanted), none)
        out[hit] = ranks[at[hit]]
        return table, out

    def table(self, part: slice = slice(None)) -> np.ndarray:
        """One row a token of the range: its hashes in the order of names."""
        return np.stack([self.tables[name][self.at[name][part]] for name in self.names], axis=1)

    def weigher(self, weights: np.ndarray, names: list[str]) -> Callable[[slice], np.ndarray]:
        """part -> sums of the weights of the named features, for a range of the tokens. What depends on the same word
        is added up once a word."""
        sums: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for name in names:
            at = self.at[name]
            own = weights[self.tables[name]]
            sums[id(at)] = (at, sums[id(at)][1] + own if id(at) in sums else own)

        def of(part: slice) -> np.ndarray:
            out = None
            for at, own in sums.values():
                got = own.take(at[part], axis=0)
                out = got if out is None else np.add(out, got, out=out)
            return out

        return of
