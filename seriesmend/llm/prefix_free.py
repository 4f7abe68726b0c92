"""Prefix-free parsing of bytes, and the order of suffixes it gives.

A rolling hash over GRAM bytes (or `length`, if that is less) makes triggers: a position is one when its hash is the leftmost least in
some window of `length` bytes. Each window start belongs to the trigger that is least in its window, and
the starts of one trigger, with the bytes of their windows, are a phrase. Neighbouring phrases share
length - 1 bytes, so no phrase is a proper prefix of what another stands for, and equal windows stand
under equal triggers wherever they occur. The distinct phrases are the dictionary; a text is its parse, the
run of its phrases. Suffixes of the corpus come in the order of the suffixes of dictionary phrases, and
where those agree, of the parse (corpus_order).
"""

from __future__ import annotations

import numpy as np

from seriesmend.llm.common import ragged
from seriesmend.llm.shingles import mix

GRAM = 16
#: Bits of a hash that decide which is least; the rest hold places.
HASH_BITS, PLACE_BITS = 42, 22


def _load(data: np.ndarray, dtype: str = "<u8") -> np.ndarray:
    """The eight bytes from each place as one number, without copies."""
    return np.ndarray((max(len(data) - 7, 0),), dtype, data, strides=(1,))


def phrases(data: np.ndarray, offsets: np.ndarray, length: int = 50, segment: int = 1 << 20) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Phrases of texts that lie end to end: (text, first window start in the text, number of windows, trigger hash).

    Works through long texts in segments that overlap by a window, so memory stays at a few segments; a
    phrase cut by a segment's end is two phrases of one trigger."""
    out = []
    n, k = len(data), len(offsets) - 1
    gram = min(GRAM, length)
    reach = length - gram + 1  # places of a window where a gram can start
    for at in range(0, max(n - length + 1, 0), segment):
        stop = min(at + segment, n - length + 1)  # window starts at .. stop
        part = np.ascontiguousarray(data[at : stop + length - 1])
        words, places = _load(part if gram >= 8 else np.concatenate([part, np.zeros(8, np.uint8)])), len(part) - gram + 1
        if gram < 8:
            words = words & np.uint64((1 << 8 * gram) - 1)
        with np.errstate(over="ignore"):
            h = mix(words[:places] * np.uint64(0x9E3779B97F4A7C15) + mix(words[max(gram - 8, 0) : max(gram - 8, 0) + places]))
        low = (h >> np.uint64(64 - HASH_BITS) << np.uint64(PLACE_BITS)) | np.arange(len(h), dtype=np.uint64)
        span = 1
        while span * 2 <= reach:
            low = np.minimum(low[:-span], low[span:])
            span *= 2
        low = np.minimum(low[: stop - at], low[reach - span : reach - span + stop - at])
        text = np.repeat(np.arange(k), np.diff(np.clip(offsets, at, stop)))
        fits = np.arange(at, stop) + length <= offsets[text + 1]
        fresh = np.ones(stop - at, bool)
        fresh[1:] = (low[1:] != low[:-1]) | (text[1:] != text[:-1]) | ~fits[:-1]
        starts = np.flatnonzero(fresh & fits)
        edges = np.append(np.flatnonzero(fresh | ~fits), stop - at)
        count = edges[np.searchsorted(edges, starts, side="right")] - starts
        out.append((text[starts], at + starts - offsets[text[starts]], count, mix(low[starts] >> np.uint64(PLACE_BITS))))  # mixed again: least hashes are small
    if not out:
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.uint64))
    return tuple(np.concatenate(x) for x in zip(*out))


def window_order(blob: np.ndarray, starts: np.ndarray, length: int = 50) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes of the dictionary that begin at starts, by their first length bytes: (order, new), where new
    marks the first of each run of suffixes that agree on them.

    Sorts by eight bytes at a time and goes on only with what still agrees."""
    words = _load(np.concatenate([blob, np.zeros(8, np.uint8)]), ">u8")
    rank = np.zeros(len(starts), np.int64)  # place of the first suffix of the same run
    open_ = np.arange(len(starts))
    if len(starts) == 0:
        return open_, np.zeros(0, bool)
    offsets = [*range(0, length - 7, 8)]
    offsets += [length - 8] if offsets[-1] + 8 < length else []
    for at in offsets:
        word = words[starts[open_] + at].astype(np.uint64)
        by = np.lexsort((word, rank[open_])) if at else np.argsort(word, kind="stable")
        open_, word = open_[by], word[by]
        group = rank[open_]
        new = np.ones(len(open_), bool)
        new[1:] = (group[1:] != group[:-1]) | (word[1:] != word[:-1])
        first = np.flatnonzero(new)
        size = np.diff(np.append(first, len(open_)))
        start_of_group = np.ones(len(open_), bool)
        start_of_group[1:] = group[1:] != group[:-1]
        base = np.maximum.accumulate(np.where(start_of_group, np.arange(len(open_)), 0))
        rank[open_] = group + np.repeat(first, size) - base
        open_ = open_[np.repeat(size > 1, size)]
        if not len(open_):
            break
    order = np.argsort(rank, kind="stable")
    return order, np.append(True, np.diff(rank[order]) != 0)


def dictionary(blob: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Equal pieces of a blob get equal numbers: (number of each piece, one piece of each number). Pieces are
    grouped by length and hash, and compared byte by byte with the first of their group."""
    raw = blob.tobytes()
    seen: dict[bytes, int] = {}
    number = np.fromiter((seen.setdefault(raw[a:b], len(seen)) for a, b in zip(starts.tolist(), (starts + lengths).tolist())), np.int64, len(starts))
    first = np.full(len(seen), -1)
    first[number[::-1]] = np.arange(len(number))[::-1]
    return number, first


def parse_ranks(parse: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Rank of each suffix of the parse (phrase numbers, texts end to end; ends: where the text of each place ends),
    a suffix ending with its text: the suffix array of the parse, by doubling."""
    rank, at, step = parse.astype(np.int64), np.arange(len(parse)), 1
    while len(at) and step < len(at):
        after = np.where(at + step < ends, rank[np.minimum(at + step, len(at) - 1)] + 1, 0)
        order = np.lexsort((after, rank))
        new = np.append(True, (np.diff(rank[order]) != 0) | (np.diff(after[order]) != 0))
        rank = rank.copy()
        rank[order], step = np.cumsum(new) - 1, step * 2
    return rank


def corpus_order(texts: list[bytes], length: int = 50) -> list[tuple[int, int]]:
    """(text, place) of all suffixes in order, each ending with its text; of equal ones the earlier text first.

    A phrase is taken with one byte more, that of the first window under the next trigger, and the last of a text to
    the text's end and an end mark that is less than any byte. So no suffix of one phrase that begins with a window is
    a proper prefix of another's: the window at its end would stand under another trigger there. Suffixes of the
    distinct phrases are put in order; where they are equal, the parse after them decides, by the rank of its suffix
    there. Holds the texts and their dictionary in memory."""
    data = np.frombuffer(b"".join(texts), np.uint8)
    offsets = np.cumsum([0, *map(len, texts)])
    text, first, count, _ = phrases(data, offsets, length, segment=len(data) + 1)
    bare = np.setdiff1d(np.flatnonzero(np.diff(offsets)), text)  # too short for a window: one phrase
    text, first, count = (np.concatenate(x) for x in ((text, bare), (first, np.zeros(len(bare), np.int64)), (count, np.zeros(len(bare), np.int64))))
    order = np.lexsort((first, text))
    text, first, count = text[order], first[order], count[order]
    last = np.append(text[1:] != text[:-1], True)[: len(text)]
    size = (offsets[1:] - offsets[:-1])[text]
    owned = np.where(last, size - first, count)  # suffixes that begin in the phrase
    stop = np.where(last, size, first + count + length)
    coded = [(data[a:b].astype(">u2") + 1).astype(">u2").tobytes() + b"\0\0" * bool(end) for a, b, end in zip(offsets[text] + first, offsets[text] + stop, last)]
    words = {w: i for i, w in enumerate(sorted(set(coded)))}  # the dictionary
    parse = np.array([words[w] for w in coded], np.int64)
    rank = parse_ranks(parse, np.searchsorted(text, text, side="right"))
    tails = sorted({w[2 * at :] for w, most in {(w, int(k)) for w, k in zip(coded, owned)} for at in range(most)})
    place = {w: i for i, w in enumerate(tails)}
    found = []
    for k, (w, t, start, most, end) in enumerate(zip(coded, text.tolist(), first.tolist(), owned.tolist(), last.tolist())):
        after = -1 if end else int(rank[k + 1])
        found += [(place[w[2 * at :]], after, t, start + at) for at in range(most)]
    return [(t, at) for _, _, t, at in sorted(found)]
