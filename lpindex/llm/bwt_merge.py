"""Burrows-Wheeler transforms of shards, and their merge by interleave refinement (numpy).

A shard is a set of byte strings.  Its transform holds, in the order of its suffixes (up to a given depth),
the bytes before each suffix (seven at a time, as one symbol) and where the suffix that begins with them stands.  Merging
interleaves the shards by their first bytes and refines this:
sorting the interleave stably by the symbols before its suffixes gives the one for prefixes seven bytes longer.
Symbols are paired twice (the pair before a suffix as one symbol), so that most rounds go on by 28 bytes.
No suffix is compared with another, and none is sorted again.  Blocks of suffixes that agree so far are kept apart; a suffix that is alone in its block is done, its
longest common prefix with any other being the length before, and leaves the refinement.  What is left
at the wanted depth are the repeated intervals.
"""

from __future__ import annotations

import numpy as np

#: Bytes in a symbol.  A byte counts one up; 0 ends a string and equals nothing.
_PACK = 7


def _concat(strings: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of all strings, each followed by an end, and where each starts."""
    sizes = np.fromiter((len(s) + 1 for s in strings), np.int64, len(strings))
    starts = np.concatenate([[0], np.cumsum(sizes)])[:-1] if len(strings) else np.zeros(0, np.int64)
    raw = np.frombuffer(b"\0".join([*strings, b""]), np.uint8).astype(np.uint16) + 1
    if len(strings):
        raw[starts + sizes - 1] = 0
    return raw, starts


def _order(keys: np.ndarray) -> np.ndarray:
    """Stable order of small non-negative keys: one sort of (key, place) as single numbers."""
    n = len(keys)
    bits = max(1, (n - 1).bit_length())
    if n and int(keys.max()) >> (63 - bits):
        return np.argsort(keys, kind="stable")
    return np.sort(keys << bits | np.arange(n)) & ((1 << bits) - 1)


def _packed(text: np.ndarray, ahead: bool) -> np.ndarray:
    """The ``_PACK`` symbols from each position on, or those before it, as one number; nothing beyond a string's end counts."""
    n = len(text)
    room = np.zeros(_PACK, np.uint16)
    wide = (np.concatenate([text, room]) if ahead else np.concatenate([room, text])).astype(np.int64)
    key, alive = np.zeros(n, np.int64), np.ones(n, bool)
    for j in range(_PACK):
        part = wide[j : j + n] if ahead else wide[_PACK - 1 - j : _PACK - 1 - j + n]
        key |= np.where(alive, part, 0) << 9 * (_PACK - 1 - j if ahead else j)
        alive &= part > 0
    if not ahead:  # with fewer symbols before it, a suffix can't be prolonged so far
        key[~alive] = 0
    return key


class Shard:
    """``before``: the symbols before each suffix in order, 0 if there are too few; ``longer``: the place of the suffix that they begin;
    ``first``: each suffix's first symbols; ``at``: its position in the shard's text."""

    def __init__(self, strings: list[bytes], depth: int) -> None:
        text, self.starts = _concat(strings)
        n = len(text)
        key = _packed(text, ahead=True)
        order = np.argsort(key)
        rank, width = np.empty(n, np.int64), _PACK
        sorted_key = key[order]
        new = np.ones(n, bool)
        new[1:] = sorted_key[1:] != sorted_key[:-1]
        rank[order] = np.maximum.accumulate(np.where(new, np.arange(n), 0))
        #: Where the text ends after each suffix: ranks beyond it mustn't be read.
        stop = np.repeat(np.append(self.starts[1:], n) - 1, np.diff(np.append(self.starts, n))) if n else np.zeros(0, np.int64)
        head = np.flatnonzero(new)
        size = np.diff(np.append(head, n))
        tied = np.flatnonzero(np.repeat(size > 1, size))  # places whose suffixes agree with a neighbour's so far
        while width < depth and len(tied):
            who = order[tied]
            reach = who + width
            second = np.where(reach <= stop[who], rank[np.minimum(reach, n - 1)] + 1, 0)
            pair = rank[who] * (n + 1) + second
            again = np.argsort(pair)
            who, pair = who[again], pair[again]
            order[tied] = who
            change = np.ones(len(tied), bool)
            change[1:] = pair[1:] != pair[:-1]
            rank[who] = tied[np.maximum.accumulate(np.where(change, np.arange(len(tied)), 0))]
            head = np.flatnonzero(change)
            size = np.diff(np.append(head, len(tied)))
            tied = tied[np.repeat(size > 1, size)]
            width *= 2
        place = np.empty(n, np.int64)
        place[order] = np.arange(n)
        self.at, self.first = order, key[order]
        self.before = _packed(text, ahead=False)[order]
        self.longer = place[np.maximum(order - _PACK, 0)]


def _ranked(symbols: np.ndarray) -> np.ndarray:
    """Symbols as small numbers in the same order; 0 stays 0."""
    return np.unique(np.append(0, symbols), return_inverse=True)[1][1:]


def merge(shards: list[Shard], depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The suffixes whose first ``depth`` bytes occur more than once: shard numbers, positions and block numbers.

    Blocks, numbered in the order of their strings, are the repeated intervals of the merged transform.  The first
    round takes what is over, the others refine the interleave by one or four times ``_PACK`` bytes.
    """
    join = lambda parts: np.concatenate([np.zeros(0, np.int64), *parts])
    base = np.concatenate([[0], np.cumsum([len(s.at) for s in shards])])[:-1].astype(np.int64)
    longer = join([s.longer + b for s, b in zip(shards, base, strict=True)])
    before = _ranked(join([s.before for s in shards]).astype(np.int64))
    over = depth % _PACK or _PACK
    rounds = (depth - over) // _PACK
    steps = [(before, longer)] * (rounds % 4)
    if rounds >= 4:
        for _ in range(2):  # 14, then 28 bytes
            back = before[longer]
            before = _ranked(np.where((before > 0) & (back > 0), back * (len(before) + 1) + before, 0))
            longer = longer[longer]
        steps += [(before, longer)] * (rounds // 4)
    first = join([s.first for s in shards]).astype(np.int64)
    order = np.flatnonzero((first >> 9 * (_PACK - over) & 511) > 0)  # as many symbols before the end
    order = order[np.argsort(first[order] >> 9 * (_PACK - over), kind="stable")]
    c = first[order] >> 9 * (_PACK - over)
    block = np.zeros(len(order), np.int64)
    for step in [None, *steps]:
        if step is not None:
            before, longer = step
            c = before[order]
            some = c > 0
            order, block, c = order[some], block[some], c[some]
            turn = _order(c)
            order, block, c = longer[order[turn]], block[turn], c[turn]
        if not len(order):
            break
        new = np.ones(len(order), bool)
        new[1:] = (c[1:] != c[:-1]) | (block[1:] != block[:-1])
        size = np.diff(np.append(np.flatnonzero(new), len(order)))
        several = size > 1
        order = order[np.repeat(several, size)]
        block = np.repeat(np.arange(int(several.sum())), size[several])
    at = join([s.at for s in shards]).astype(np.int64)[order]
    return np.searchsorted(base, order, "right") - 1, at, block


def repeated(strings: list[bytes], depth: int, shards: int = 4) -> list[np.ndarray]:
    """For each string, the sorted positions at which ``depth`` bytes start that also start elsewhere."""
    dealt = [list(range(i, len(strings), shards)) for i in range(min(shards, len(strings)))]
    built = [Shard([strings[i] for i in own], depth) for own in dealt]
    number, at, _ = merge(built, depth)
    out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(strings)
    for k, (own, shard) in enumerate(zip(dealt, built, strict=True)):
        mine = np.sort(at[number == k])
        cut = np.searchsorted(mine, np.append(shard.starts, 1 << 62))
        for j, i in enumerate(own):
            if cut[j + 1] > cut[j]:
                out[i] = mine[cut[j] : cut[j + 1]] - shard.starts[j]
    return out
