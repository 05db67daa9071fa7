"""Front-coded sorted runs of byte strings and their merge by a loser tree that knows common prefixes."""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
import zstandard

#: A key with the place it was first seen: (key, (document id, variant), start).
Entry = tuple[bytes, tuple[int, int], int]


def common_prefix(a: bytes, b: bytes, known: int = 0) -> int:
    """The length of the common prefix, of which `known` bytes need no comparison."""
    n = min(len(a), len(b))
    x = int.from_bytes(a[known:n], "big") ^ int.from_bytes(b[known:n], "big")
    return n - (x.bit_length() + 7) // 8


def pack(entries: list[Entry]) -> bytes:
    """A run, entries in order of their keys (under 256 bytes): for each the length of the prefix that
    it shares with the one before, the rest of the key, and its place."""
    shared, rest, tails, before = bytearray(), bytearray(), [], b""
    for key, _, _ in entries:
        n = common_prefix(before, key)
        shared.append(n)
        rest.append(len(key) - n)
        tails.append(key[n:])
        before = key
    docs = np.array([e[1] for e in entries], np.int64).reshape(-1, 2).T.tobytes()
    starts = np.array([e[2] for e in entries], np.int64).tobytes()
    return zstandard.ZstdCompressor(level=1).compress(b"".join((struct.pack("<I", len(entries)), shared, rest, docs, starts, *tails)))


class Run:
    """Reads a packed run: `key`, `shared` (prefix with the key before), `doc`, `start`; key None at its end."""

    def __init__(self, blob: bytes):
        data = zstandard.ZstdDecompressor().decompress(blob)
        (n,) = struct.unpack_from("<I", data)
        self.lengths, self.rest = data[4 : 4 + n], data[4 + n : 4 + 2 * n]
        at = 4 + 2 * n
        ids, variants, self.starts = np.frombuffer(data, np.int64, 3 * n, at).reshape(3, n).tolist()
        self.docs = list(zip(ids, variants, strict=True))
        self.data, self.at, self.i, self.n = data, at + 24 * n, 0, n
        self.key: bytes | None = b""
        self.shared = self.start = 0
        self.doc = (0, 0)
        self.step()

    def step(self) -> None:
        i = self.i
        if i >= self.n:
            self.key = None
            return
        self.shared, to = self.lengths[i], self.at + self.rest[i]
        self.key = self.key[: self.shared] + self.data[self.at : to]
        self.doc, self.start, self.at, self.i = self.docs[i], self.starts[i], to, i + 1


def merge(runs: list[Run]) -> Iterator[tuple[bytes, tuple[int, int], int, int]]:
    """(key, doc, start, shared with the key before) of all runs in order.

    Every candidate carries the length of the prefix that it shares with the key last given out. Of two
    candidates the one that shares more is the smaller; only where they share equally much are bytes
    compared, from there on, and the loser then keeps what it shares with the winner. A run's next key
    enters with its front-coded length, which is counted from the very key given out."""
    k = len(runs)
    if not k:
        return
    known = [0] * k  # prefix shared with the last winner on the path

    def play(a: int, b: int) -> tuple[int, int]:
        """(winner, loser)"""
        if a < 0 or runs[a].key is None:
            return b, a
        if b < 0 or runs[b].key is None:
            return a, b
        x, y = known[a], known[b]
        if x != y:
            return (a, b) if x > y else (b, a)
        p, q = runs[a].key, runs[b].key
        n = common_prefix(p, q, x)
        winner, loser = (a, b) if p[n : n + 1] <= q[n : n + 1] else (b, a)
        known[loser] = n
        return winner, loser

    size = 1 << (k - 1).bit_length()
    losers, round_ = [-1] * size, [*range(k), *[-1] * (size - k)]
    level = size
    while len(round_) > 1:
        level //= 2
        up = []
        for i in range(level):
            w, losers[level + i] = play(round_[2 * i], round_[2 * i + 1])
            up.append(w)
        round_ = up
    champion = round_[0]
    while champion >= 0 and (run := runs[champion]).key is not None:
        yield run.key, run.doc, run.start, known[champion]
        run.step()
        known[champion] = run.shared
        node, w = (champion + size) // 2, champion
        while node:
            rival = losers[node]
            if rival >= 0 and runs[rival].key is not None:
                w, losers[node] = play(w, rival)
            node //= 2
        champion = w
