"""Sets of word shingles as sorted arrays of 64-bit numbers, for many texts at a time."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np

SIZE = 5
#: Bytes of text that are turned into numbers at a time (one longer text is a block of its own).
BLOCK = 1 << 17
#: Bytes whose words are numbered at a time.
PIECE = 1 << 21

_TABLE = bytes(b + 32 if 0x41 <= b <= 0x5A else 32 if b in (32, 9, 10, 11, 12, 13) else b for b in range(256))
_BASE = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1
HEAVY_BITS = 20


def mix(x: np.ndarray) -> np.ndarray:
    """A fixed permutation of 64-bit numbers that spreads every bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Shingler:
    """``heavy``: shingles that many texts hold; they sort behind all others, so that prefixes are made of rare ones."""

    def __init__(self, heavy: np.ndarray | None = None):
        self.heavy = np.sort(heavy) if heavy is not None and len(heavy) else None
        if self.heavy is not None:
            self.bits = np.zeros(1 << HEAVY_BITS, bool)
            self.bits[(self.heavy & np.uint64((1 << HEAVY_BITS) - 1)).astype(np.int64)] = True
        self.power = self.inverse = np.ones(0, np.uint64)

    def _powers(self, n: int) -> None:
        if len(self.power) < n:
            n = max(n, BLOCK + BLOCK // 4)
            for name, base in (("power", _BASE), ("inverse", pow(_BASE, -1, 1 << 64))):
                out = np.full(n, base, np.uint64)
                out[0] = 1
                setattr(self, name, np.multiply.accumulate(out))

    def sets(self, texts: Iterable[bytes | None]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """For blocks of texts: number of the first text, tokens of the block's texts one after the other, and each
        text's number of tokens. A text's tokens are distinct and ascend. Only one block is held at a time."""
        first, block, size = 0, [], 0
        for t in texts:
            block.append(t or b"")
            size += len(block[-1]) + 1
            if size >= BLOCK:
                yield (first, *self._block(block))
                first, block, size = first + len(block), [], 0
        if block:
            yield (first, *self._block(block))

    def _words(self, data: bytes) -> tuple[np.ndarray, np.ndarray]:
        """Places and numbers of the words of white-space separated bytes, some megabytes at a time."""
        places, numbers, start = [], [], 0
        while start < len(data) - 1:
            stop = len(data) if len(data) - start <= PIECE else data.find(b" ", start + PIECE) + 1 or len(data)
            bytes_ = np.frombuffer(data[start:stop], np.uint8)
            gap = bytes_ == 32
            at = np.flatnonzero(gap[:-1] & ~gap[1:]) + 1
            end = np.flatnonzero(~gap[:-1] & gap[1:]) + 1
            self._powers(len(bytes_) + 1)
            total = np.concatenate([np.zeros(1, np.uint64), np.cumsum((bytes_.astype(np.uint64) + np.uint64(1)) * self.power[: len(bytes_)])])
            numbers.append(mix((total[end] - total[at]) * self.inverse[at] ^ (end - at).astype(np.uint64) << np.uint64(40)))
            places.append(at + start)
            start = stop - 1  # the white space that ends a piece begins the next one
        return np.concatenate(places), np.concatenate(numbers)

    def _block(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        data = b" " + b" ".join(texts).translate(_TABLE) + b" "
        begins = 1 + np.concatenate([[0], np.cumsum([len(t) + 1 for t in texts])])[:-1]
        at, word = self._words(data)
        if not len(at):
            return np.zeros(0, np.uint64), np.zeros(len(texts), np.int64)
        owner = np.searchsorted(begins, at, "right") - 1
        n = np.bincount(owner, minlength=len(texts))
        # windows of SIZE words inside one text
        run = np.zeros(max(0, len(word) - SIZE + 1), np.uint64)
        for k in range(SIZE):
            run = mix(run + word[k : k + len(run)] + np.uint64(k + 1))
        inside = owner[: len(run)] == owner[SIZE - 1 :] if len(run) else np.zeros(0, bool)
        tokens, owners = run[inside], owner[: len(run)][inside]
        # shorter texts are one token whole
        short = np.flatnonzero((n > 0) & (n < SIZE))
        if len(short):
            starts = np.concatenate([[0], np.cumsum(n)])[:-1]
            whole = np.full(len(short), 77, np.uint64) + n[short].astype(np.uint64)
            for k in range(SIZE - 1):
                has = n[short] > k
                whole[has] = mix(whole[has] + word[starts[short[has]] + k] + np.uint64(k + 101))
            tokens, owners = np.concatenate([tokens, whole]), np.concatenate([owners, short])
        tokens = self._ranked(tokens)
        order = np.lexsort((tokens, owners))
        tokens, owners = tokens[order], owners[order]
        new = np.ones(len(tokens), bool)
        new[1:] = (tokens[1:] != tokens[:-1]) | (owners[1:] != owners[:-1])
        tokens, owners = tokens[new], owners[new]
        return tokens, np.bincount(owners, minlength=len(texts))

    def _ranked(self, tokens: np.ndarray) -> np.ndarray:
        tokens = tokens >> np.uint64(1)
        if self.heavy is None:
            return tokens
        near = np.flatnonzero(self.bits[(tokens & np.uint64((1 << HEAVY_BITS) - 1)).astype(np.int64)])
        some = tokens[near]
        spot = np.minimum(np.searchsorted(self.heavy, some), len(self.heavy) - 1)
        hit = near[self.heavy[spot] == some]
        tokens[hit] |= np.uint64(1 << 63)
        return tokens


def keys_of(tokens: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """16 bytes for each text's set, equal for equal sets; zeros for empty ones."""
    out = np.zeros((len(counts), 2), np.uint64)
    full = np.flatnonzero(counts)
    if len(full):
        starts = (np.cumsum(counts) - counts)[full]
        out[full, 0] = np.add.reduceat(mix(tokens), starts)
        out[full, 1] = np.add.reduceat(mix(tokens ^ np.uint64(_BASE)), starts)
    return out


def prefix_lengths(counts: np.ndarray, percent: int) -> np.ndarray:
    """Tokens at the front of a set of which any set at least that similar must share one."""
    return np.where(counts > 0, counts - (counts * percent + 99) // 100 + 1, 0)


def folded(tokens: np.ndarray, bits: int) -> np.ndarray:
    return (mix(tokens) & np.uint64((1 << bits) - 1)).astype(np.int64)


def signatures(tokens: np.ndarray, counts: np.ndarray) -> list[bytes]:
    """For each text a bitmap of its tokens, folded to a power of two of at least as many bits as it has tokens."""
    size = np.maximum(64, 1 << np.ceil(np.log2(np.maximum(counts, 1))).astype(np.int64))
    at = np.cumsum(size) - size
    flat = np.zeros(int(size.sum()), bool)
    owner = np.repeat(np.arange(len(counts)), counts)
    spot = (mix(tokens ^ np.uint64(0x5851F42D4C957F2D)) & (size[owner] - 1).astype(np.uint64)).astype(np.int64)
    flat[at[owner] + spot] = True
    packed = np.packbits(flat, bitorder="little").tobytes()
    return [packed[a // 8 : (a + n) // 8] for a, n in zip(at.tolist(), size.tolist(), strict=True)]


def fold_to(bits: int, have: int, want: int) -> int:
    """A bitmap of ``have`` bits as one of ``want`` bits: a token's place is its number's low bits in either."""
    while have > want:
        have //= 2
        bits = bits >> have | bits & (1 << have) - 1
    return bits


def most_common(n: int, own: bytes, other: bytes) -> int:
    """No set behind ``other`` shares more tokens than this with the set of n tokens behind ``own``."""
    size = 8 * min(len(own), len(other))
    a = fold_to(int.from_bytes(own, "little"), 8 * len(own), size)
    b = fold_to(int.from_bytes(other, "little"), 8 * len(other), size)
    return n - (a & ~b).bit_count()
