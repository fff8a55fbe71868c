"""Content-defined phrases of a byte string, found by rolling-hash triggers.

A trigger is the least rolling hash (rightmost of equals) of ``GRAM`` bytes among the ``REACH`` grams
of a window; GRAM + REACH - 1 is the window, so every window of ``WINDOW`` bytes has exactly one
trigger, and equal windows have theirs at the same place. The windows that share a trigger form a
phrase: equal text makes equal phrases, whatever surrounds it.
"""

from __future__ import annotations

from graphkw.llm.common import mix64, worker_cache

WINDOW = 50
GRAM = 24
REACH = WINDOW - GRAM + 1

# Fixed odd multiplier of the rolling hash, modulo 2**64.
MULTIPLIER = 0x9E6C63D0876A9A35


def _powers(n: int):
    """Powers of the multiplier and of its inverse, and a random word for each byte value."""
    import numpy as np

    held = worker_cache("phrases", dict)
    if held.get("n", -1) < n:
        size = max(n, 1 << 20)
        for name, base in (("up", MULTIPLIER), ("down", pow(MULTIPLIER, -1, 1 << 64))):
            p = np.full(size + 1, base, np.uint64)
            p[0] = 1
            held[name] = np.cumprod(p, dtype=np.uint64)
        held["word"] = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))
        held["n"] = size
    return held["up"], held["down"], held["word"]


class Phrases:
    """Phrases of a block of documents; ends are the documents' end offsets in raw."""

    def __init__(self, raw: bytes, ends):
        import numpy as np

        self.ends, n = ends, len(raw)
        up, self.down, word = _powers(n)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(word[np.frombuffer(raw, np.uint8)] * up[:n], out=self.sums[1:])
        if n < WINDOW:
            self.first = self.last = self.trigger = self.doc = np.zeros(0, np.int64)
            self.trigger_hash = self.phrase_hash = np.zeros(0, np.uint64)
            return
        gram = self.hashes(np.arange(n - GRAM + 1), GRAM)
        low = np.uint64((1 << max(24, n.bit_length())) - 1)
        least = (gram & ~low) | (low - np.arange(len(gram), dtype=np.uint64))
        width = 1
        while 2 * width <= REACH:
            least = np.minimum(least[:-width], least[width:])
            width *= 2
        if width < REACH:
            least = np.minimum(least[: len(least) - (REACH - width)], least[REACH - width :])
        trigger = (low - (least & low)).astype(np.int64)
        inside = np.ones(len(trigger), bool)
        off = (ends[:-1, None] - np.arange(1, WINDOW)).ravel()
        inside[off[(off >= 0) & (off < len(inside))]] = False
        at = np.flatnonzero(inside)
        t = trigger[at]
        new = np.ones(len(at), bool)
        new[1:] = (np.diff(at) != 1) | (np.diff(t) != 0)
        begin = np.flatnonzero(new)
        stop = np.r_[begin[1:], len(at)] - 1 if len(at) else begin
        self.first, self.last, self.trigger = at[begin], at[stop], t[begin]
        self.trigger_hash = gram[self.trigger]
        size = self.last - self.first + WINDOW
        shape = mix64((size * 64 + (self.trigger - self.first)).astype(np.uint64))
        self.phrase_hash = mix64(((self.sums[self.first + size] - self.sums[self.first]) * self.down[self.first]) ^ shape)
        self.doc = np.searchsorted(ends, self.first, "right")

    def hashes(self, at, size: int):
        """Hash of the ``size`` bytes from each offset."""
        return mix64((self.sums[at + size] - self.sums[at]) * self.down[at])
