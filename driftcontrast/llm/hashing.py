"""Word and window hashes of many texts at once, in numpy."""

from __future__ import annotations

import numpy as np

_R, _C1, _C2 = (np.uint64(x) for x in (0x9E3779B97F4A7C15 | 1, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F))
_MASK = (1 << 64) - 1
_POWERS: dict[str, np.ndarray] = {}

#: What parts words: the space and the control characters 9 to 13.
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd number modulo 2**64, and of its inverse."""
    if len(_POWERS.get("up", ())) < n:
        size = max(n, 1 << 20)
        inverse = np.uint64(pow(int(_R), -1, 1 << 64))
        for name, base in (("up", _R), ("down", inverse)):
            x = np.full(size, base, np.uint64)
            x[0] = 1
            _POWERS[name] = np.cumprod(x)
    return _POWERS["up"][:n], _POWERS["down"][:n]


class Words:
    """The words of some texts in order: begin and end in the joined bytes, and the number of each one's text."""

    def __init__(self, texts: list[bytes | None]):
        self.raw = b"\n".join(t or b"" for t in texts)
        self.bytes = np.frombuffer(self.raw, np.uint8)
        blank = np.concatenate([[True], _BLANK[self.bytes], [True]])
        edge = np.flatnonzero(blank[1:] != blank[:-1])
        self.begin, self.end = edge[::2], edge[1::2]
        sizes = np.array([len(t or b"") + 1 for t in texts], np.int64)
        self.text_end = np.cumsum(sizes) - 1 if len(sizes) else sizes
        self.text = np.searchsorted(self.text_end, self.begin, "right")
        self.count = np.bincount(self.text, minlength=len(texts)) if len(texts) else np.zeros(0, np.int64)
        self.first = np.cumsum(self.count) - self.count  # of each text

    def __len__(self) -> int:
        return len(self.begin)

    def hashes(self, lower: bool = False) -> np.ndarray:
        """A 64-bit hash of each word; lower: of its form with A-Z in lower case."""
        raw = self.bytes
        if lower:
            raw = raw + ((raw >= 0x41) & (raw <= 0x5A)).view(np.uint8) * np.uint8(32)
        up, down = powers(len(raw) + 1)
        total = np.zeros(len(raw) + 1, np.uint64)
        np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[:-1], out=total[1:])
        size = (self.end - self.begin).astype(np.uint64)
        return mix((total[self.end] - total[self.begin]) * down[self.begin] + size * _C1)

    def fits(self, length: int) -> np.ndarray:
        """Where a window of so many words lies in one text."""
        n = len(self)
        out = np.zeros(n, bool)
        if n >= length:
            out[: n - length + 1] = self.text[: n - length + 1] == self.text[length - 1 :]
        return out


def windows(words: np.ndarray, length: int, second: bool = False) -> np.ndarray:
    """A hash of each run of length words (those at the end run short; see fits). second: another, independent one."""
    c = int(_C2 if second else _C1)
    n = len(words)
    out = words.copy()
    have, factor = 1, c  # out holds runs of have words, factor is c ** have
    for b in bin(length)[3:]:
        if have < n:
            out[: n - have] += np.uint64(factor) * out[have:].copy()
        have, factor = have * 2, factor * factor & _MASK
        if b == "1":
            longer = words.copy()
            if n > 1:
                longer[: n - 1] += np.uint64(c) * out[1:]
            out, have, factor = longer, have + 1, factor * c & _MASK
    return mix(out + np.uint64(length))
