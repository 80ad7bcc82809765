"""Byte-level BPE over whole Arrow columns.

The text is cut into words as the vocabulary's pattern does (contractions; a run of letters, of
digits or of other signs, each with the blank before it; white space), but for a whole slice
at once with numpy.  Words are told apart by 64-bit hashes, so each distinct word is encoded
once for a slice, and the ids are gathered in one step.

With `added`, texts are first cut at the added tokens of the file, which keep their own ids, as
the library does by default; without it their signs are plain text.
"""

from __future__ import annotations

import re
import sys
import unicodedata
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa

from .scan import prefix_sums, span_hash

LETTER, DIGIT, SPACE, OTHER = 1, 2, 3, 4
# fixed values: what the pattern's \\s matches
_SPACES = [0x09, 0x0A, 0x0B, 0x0C, 0x0D, 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]
_CACHE_WORDS = 400_000


@lru_cache(maxsize=1)
def _classes() -> np.ndarray:
    kinds = {"L": LETTER, "N": DIGIT}
    out = np.fromiter((kinds.get(unicodedata.category(chr(c))[0], OTHER) for c in range(sys.maxunicode + 1)), np.uint8, sys.maxunicode + 1)
    out[_SPACES] = SPACE
    return out


def cuts(points: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Where words start, for code points of texts that end at `ends`."""
    n = len(points)
    kind = _classes()[points]
    first = np.zeros(n + 1, bool)
    first[0] = True
    first[ends] = True
    first = first[:n]
    start = first.copy()
    start[1:] |= kind[1:] != kind[:-1]
    space = kind == SPACE
    last = np.ones(n, bool)  # of its run of white space, before something else in the same text
    last[:-1] = space[:-1] & ~space[1:] & ~first[1:]
    last[-1] = False
    last &= space
    blank = last & (points == 0x20)
    start |= last  # the run leaves its last sign to what follows
    joined = np.zeros(n, bool)
    joined[1:] = blank[:-1]
    start[joined] = False  # a blank goes with the run after it
    # contractions: an apostrophe that starts a word and has letters after it
    spot = np.flatnonzero((points == 0x27) & start)
    spot = spot[spot + 1 < n]
    spot = spot[~first[spot + 1]]
    if len(spot):
        one = points[spot + 1]
        inside = (spot + 2 < n) & ~first[np.minimum(spot + 2, n - 1)]
        two = np.where(inside, points[np.minimum(spot + 2, n - 1)], 0)
        short = np.isin(one, [0x73, 0x74, 0x6D, 0x64])
        long = ((one == 0x72) | (one == 0x76)) & (two == 0x65) | (one == 0x6C) & (two == 0x6C)
        start[spot[short | long] + 1] = False
        for at, width in ((spot[short], 2), (spot[long & ~short], 3)):
            after = at + width
            after = after[after < n]
            after = after[kind[after] == LETTER]
            start[after] = True
    return np.flatnonzero(start)


@lru_cache(maxsize=4)
def encoder(vocabulary: str, added: bool = False):
    """A function from a string column to (ids, ends): ids of all texts, and where each text's ids end."""
    from tokenizers import Tokenizer

    import tiktoken

    whole = Tokenizer.from_file(vocabulary)
    ranks = {_raw(token): n for token, n in whole.get_vocab().items() if token not in _special(whole)}
    bpe = tiktoken.Encoding("words", pat_str=r"[\s\S]+", mergeable_ranks=ranks, special_tokens={})
    marks, mark_ids = _added(whole) if added else (None, {})
    # words met so far: sorted hashes, and where their ids stand in the pool
    known = {"keys": np.zeros(0, np.uint64), "origin": np.zeros(0, np.int64), "size": np.zeros(0, np.int64), "pool": np.zeros(0, np.uint32)}

    def learn(keys: np.ndarray, found: list[str]) -> None:
        if len(known["keys"]) > _CACHE_WORDS:
            known.update(keys=known["keys"][:0], origin=known["origin"][:0], size=known["size"][:0], pool=known["pool"][:0])
        coded = list(map(bpe.encode_ordinary, found))
        size = np.fromiter(map(len, coded), np.int64, len(coded))
        origin = len(known["pool"]) + np.cumsum(size) - size
        order = np.argsort(merged := np.concatenate([known["keys"], keys]), kind="stable")
        known["keys"] = merged[order]
        known["origin"] = np.concatenate([known["origin"], origin])[order]
        known["size"] = np.concatenate([known["size"], size])[order]
        known["pool"] = np.concatenate([known["pool"], np.fromiter(chain.from_iterable(coded), np.uint32, int(size.sum()))])

    def lookup(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        spot = np.minimum(np.searchsorted(known["keys"], keys), max(len(known["keys"]) - 1, 0))
        return spot, known["keys"][spot] == keys if len(known["keys"]) else np.zeros(len(keys), bool)

    def encode(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        texts = ["" if x is None else x for x in column.to_pylist()]
        if marks is None or not any(map(marks.search, texts)):
            return plain(texts)
        # parts of each text: plain, mark, plain, ...
        parts = [marks.split(x) for x in texts]
        found, stop = plain([x for p in parts for x in p[::2]])
        stops = iter(stop.tolist())
        out, at, n, ends = [], 0, 0, []
        for p in parts:
            for i, x in enumerate(p):
                if i % 2:
                    out.append(mark_ids[x])
                    n += 1
                else:
                    to = next(stops)
                    out.append(found[at:to])
                    n += to - at
                    at = to
            ends.append(n)
        return np.concatenate(out), np.array(ends, np.int64)

    def plain(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ends = np.cumsum([len(x) for x in texts])
        if not texts or not ends[-1]:
            return np.zeros(0, np.uint32), np.zeros(len(texts), np.int64)
        joined = "".join(texts)
        points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), "<u4")
        at = cuts(points, ends[ends < len(points)])
        to = np.append(at[1:], len(points))
        keys, spot, which = np.unique(span_hash(prefix_sums(points), at, to), return_index=True, return_inverse=True)
        at_key, hit = lookup(keys)
        if not hit.all():
            if len(known["keys"]) > _CACHE_WORDS:  # begin anew, with all words of this slice
                hit[:] = False
            new = spot[~hit]
            learn(keys[~hit], [joined[a:b] for a, b in zip(at[new].tolist(), to[new].tolist())])
            at_key, hit = lookup(keys)
        origin, size, pool = known["origin"][at_key], known["size"][at_key], known["pool"]
        each = size[which]
        total = np.cumsum(each)
        ids = pool[np.repeat(origin[which] - (total - each), each) + np.arange(total[-1])]
        words_before = np.searchsorted(at, ends, "left")
        return ids, np.append(0, total)[words_before]

    return encode


def _special(whole) -> set[str]:
    return {x.content for x in whole.get_added_tokens_decoder().values() if x.special}


def _added(whole) -> tuple[re.Pattern | None, dict[str, np.ndarray]]:
    """A pattern that finds the added tokens of the file, the longest first, and their ids."""
    found = whole.get_added_tokens_decoder()
    if any(x.lstrip or x.rstrip or x.single_word or x.normalized and whole.normalizer for x in found.values()):
        raise ValueError("added tokens that take blanks, stand only as words, or are normalized can't be matched")
    ids = {x.content: np.array([n], np.uint32) for n, x in found.items() if x.content}
    return re.compile("(" + "|".join(map(re.escape, sorted(ids, key=len, reverse=True))) + ")") if ids else None, ids


@lru_cache(maxsize=1)
def _letters() -> dict[str, int]:
    """The vocabulary file writes bytes as printable signs: those that print stand for themselves, the others follow from 256 on."""
    plain = [b for b in range(256) if 0x21 <= b <= 0x7E or 0xA1 <= b <= 0xAC or 0xAE <= b]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def _raw(token: str) -> bytes:
    return bytes(_letters()[c] for c in token)
