"""Canonical length-limited Huffman codes over integer symbols, vectorised.

Code lengths are optimal under a limit (package-merge); codes are canonical, so symbol and length alone restore
them.  A stream is cut into lanes of ``LANE`` symbols whose bit offsets are kept as checkpoints: decoding looks up
``limit`` bits at a time in one table, and steps through all lanes of many blocks at once.
"""

from __future__ import annotations

import numpy as np

LIMIT = 16
LANE = 512


def code_lengths(counts: np.ndarray, limit: int = LIMIT) -> np.ndarray:
    """Bits for each symbol (0 where the count is 0), of least total cost with none over ``limit``."""
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), dtype=np.uint8)
    if len(used) <= 1:
        out[used] = 1
        return out
    if len(used) > 1 << limit:
        raise ValueError("more symbols than codes")
    order = used[np.argsort(counts[used], kind="stable")]
    weight = counts[order].astype(object) if counts.max() > 2**53 else counts[order].astype(np.float64)
    n = len(order)
    # package-merge: levels[i] holds, in order of weight, which entries are leaves
    levels: list[np.ndarray] = []
    packed = weight[:0]
    for _ in range(limit):
        merged = np.concatenate([weight, packed])
        by = np.argsort(merged, kind="stable")
        levels.append(by < n)
        merged = merged[by]
        even = len(merged) // 2 * 2
        packed = merged[0:even:2] + merged[1:even:2]
    bits = np.zeros(n, dtype=np.int64)
    take = 2 * n - 2
    for leaf in reversed(levels):
        leaves = int(leaf[:take].sum())
        bits[:leaves] += 1
        take = 2 * (take - leaves)
    out[order] = bits
    return out


def canonical(lengths: np.ndarray) -> np.ndarray:
    """The code of each symbol, in order of length and symbol."""
    codes = np.zeros(len(lengths), dtype=np.uint64)
    used = np.flatnonzero(lengths)
    order = used[np.lexsort((used, lengths[used]))]
    if not len(order):
        return codes
    top = int(lengths.max())
    step = np.uint64(1) << (top - lengths[order].astype(np.int64)).astype(np.uint64)
    left = np.concatenate([[np.uint64(0)], np.cumsum(step)[:-1]])  # codes left-aligned to the longest
    codes[order] = left >> (top - lengths[order].astype(np.int64)).astype(np.uint64)
    return codes


def encode(symbols: np.ndarray, lengths: np.ndarray, codes: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The bit stream (big-endian 64-bit words) and the bit offset of every lane."""
    size = lengths.astype(np.int64)[symbols]
    end = np.cumsum(size)
    bits = int(end[-1]) if len(end) else 0
    words = np.zeros((bits + 63) // 64 + 1, dtype=np.uint64)
    if len(symbols):
        start = end - size
        word = start >> 6
        spare = 64 - (end - (word << 6))  # negative: the code runs on into the next word
        value = codes[symbols]
        over = np.flatnonzero(spare < 0)
        tail = value[over] << (64 + spare[over]).astype(np.uint64)
        head = value << (spare & 63).astype(np.uint64)
        head[over] = value[over] >> (-spare[over]).astype(np.uint64)
        first = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
        words[word[first]] = np.add.reduceat(head, first)
        words[word[over] + 1] |= tail
        lanes = start[::LANE]
    else:
        lanes = np.zeros(0, dtype=np.int64)
    return words.astype(">u8").tobytes(), lanes


class Decoder:
    def __init__(self, lengths: np.ndarray):
        self.top = max(1, int(lengths.max(initial=0)))
        used = np.flatnonzero(lengths)
        order = used[np.lexsort((used, lengths[used]))]
        span = (1 << (self.top - lengths[order].astype(np.int64))).astype(np.int64)
        self.symbol = np.zeros(1 << self.top, dtype=np.int64)
        self.bits = np.zeros(1 << self.top, dtype=np.int64)
        filled = int(span.sum())
        self.symbol[:filled] = np.repeat(order, span)
        self.bits[:filled] = np.repeat(lengths[order].astype(np.int64), span)

    def decode(self, streams: list[bytes], offsets: list[np.ndarray], counts: list[int]) -> list[np.ndarray]:
        """The symbols of each block; all lanes of all blocks advance together."""
        if not streams:
            return []
        words = np.frombuffer(b"".join(streams) + bytes(8), dtype=">u8").astype(np.uint64)
        base = np.concatenate([[0], np.cumsum([len(s) * 8 for s in streams])])
        lanes = [len(o) for o in offsets]
        at = np.concatenate([np.zeros(0, np.int64), *[o.astype(np.int64) + b for o, b in zip(offsets, base[:-1], strict=True)]])
        whole = np.array(counts, dtype=np.int64)
        lane_no = np.arange(len(at)) - np.repeat(np.concatenate([[0], np.cumsum(lanes)])[:-1], lanes)
        size = np.minimum(np.repeat(whole, lanes) - lane_no * LANE, LANE)
        out = np.zeros((int(size.max(initial=0)), len(at)), dtype=np.uint16 if len(self.symbol) and self.symbol.max() < 65536 else np.int64)
        shift = np.uint64(64 - self.top)
        for step in range(len(out)):
            word, into = at >> 6, (at & 63).astype(np.uint64)
            window = (words[word] << into) | ((words[np.minimum(word + 1, len(words) - 1)] >> np.uint64(1)) >> (np.uint64(63) - into))
            place = (window >> shift).astype(np.int64)
            out[step] = self.symbol[place]
            at = at + np.where(step < size, self.bits[place], 0)
        ends = np.concatenate([[0], np.cumsum(lanes)])
        flat = out.T  # a lane a row
        return [flat[a:b].ravel()[:n] if (b - a) * len(out) >= n and len(out) == LANE else np.concatenate([np.zeros(0, flat.dtype), *[flat[i, : size[i]] for i in range(a, b)]]) for a, b, n in zip(ends[:-1], ends[1:], counts, strict=True)]
