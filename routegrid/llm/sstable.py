"""A sorted-string table in one file: prefix-compressed blocks, a sparse block index, a Bloom filter and a footer.

Layout: blocks, then index, then filter, then footer. Keys ascend (equal keys may repeat). Inside a block each entry stores how many
key bytes it shares with the one before, its own rest and its value; every RESTART entries the key is whole, and the block ends with
the offsets of those restarts, so that a lookup is a binary search over blocks, then over restarts, then a short scan.
"""

from __future__ import annotations

import struct
import zlib
from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import xxhash
import zstandard

#: Fixed values of the format.
MAGIC = b"RGSST001"
RESTART = 16
BITS_PER_KEY = 10
PROBES = 7
FOOTER = struct.Struct("<QQQQQI8s")
ENTRY = struct.Struct("<HHI")
INDEX = struct.Struct("<HQIQQ")


def bloom_bits(key: bytes, n_bits: int) -> list[int]:
    a, b = xxhash.xxh64_intdigest(key), xxhash.xxh64_intdigest(key, 1) | 1
    return [(a + i * b & 0xFFFFFFFFFFFFFFFF) % n_bits for i in range(PROBES)]


class Writer:
    """sink: a binary file object. add() takes ascending keys; weight is summed per block and file (here: tokens)."""

    def __init__(self, sink, block_bytes: int = 256 << 10, level: int = 1):
        self.sink, self.block_bytes, self.pack = sink, block_bytes, zstandard.ZstdCompressor(level=level)
        self.at, self.index, self.keys, self.weight = 0, [], [], 0
        self._open()

    def _open(self):
        self.parts, self.size, self.restarts, self.n, self.block_weight, self.last, self.first = [], 0, [], 0, 0, b"", b""

    def add(self, key: bytes, value: bytes, weight: int = 0) -> None:
        if self.keys and key < self.keys[-1]:
            raise ValueError("keys must ascend")
        shared = 0
        if self.n % RESTART == 0:
            self.restarts.append(self.size)
        else:
            while shared < min(len(key), len(self.last)) and key[shared] == self.last[shared]:
                shared += 1
        entry = ENTRY.pack(shared, len(key) - shared, len(value)) + key[shared:]
        self.parts += [entry, value]
        self.size += len(entry) + len(value)
        self.first = self.first if self.n else key
        self.n, self.last, self.block_weight = self.n + 1, key, self.block_weight + weight
        self.keys.append(key)
        if self.size >= self.block_bytes:
            self._flush()

    def _flush(self):
        if self.n:
            raw = b"".join(self.parts) + struct.pack(f"<{len(self.restarts)}II", *self.restarts, len(self.restarts))
            packed = self.pack.compress(raw)
            self.sink.write(packed)
            self.index.append((self.first, self.at, len(packed), self.n, self.block_weight))
            self.at, self.weight = self.at + len(packed), self.weight + self.block_weight
        self._open()

    def close(self) -> int:
        """Writes index, filter and footer; gives the file's length."""
        self._flush()
        index = b"".join(INDEX.pack(len(k), *rest) + k for k, *rest in self.index)
        n_bits = max(64, len(self.keys) * BITS_PER_KEY)
        bloom = bytearray((n_bits + 7) // 8)
        for key in set(self.keys):
            for i in bloom_bits(key, n_bits):
                bloom[i >> 3] |= 1 << (i & 7)
        tail = index + bytes(bloom)
        self.sink.write(tail)
        self.sink.write(FOOTER.pack(self.at, len(index), n_bits, len(self.keys), self.weight, zlib.crc32(tail), MAGIC))
        return self.at + len(tail) + FOOTER.size


class Reader:
    """source: a seekable binary file object."""

    def __init__(self, source):
        self.source, self.unpack = source, zstandard.ZstdDecompressor()
        end = source.seek(0, 2)
        source.seek(end - FOOTER.size)
        self.blocks_end, index_len, self.n_bits, self.n_keys, self.weight, crc, magic = FOOTER.unpack(source.read(FOOTER.size))
        source.seek(self.blocks_end)
        tail = source.read(end - FOOTER.size - self.blocks_end)
        if magic != MAGIC or zlib.crc32(tail) != crc:
            raise ValueError("not a whole sorted-string table")
        self.bloom, self.index, at = tail[index_len:], [], 0
        while at < index_len:
            k, *rest = INDEX.unpack_from(tail, at)
            at += INDEX.size
            self.index.append((tail[at : at + k], *rest))
            at += k
        self.firsts = [x[0] for x in self.index]

    def _block(self, i: int) -> tuple[bytes, tuple[int, ...]]:
        _, at, size, *_ = self.index[i]
        self.source.seek(at)
        raw = self.unpack.decompress(self.source.read(size))
        (n,) = struct.unpack_from("<I", raw, len(raw) - 4)
        return raw, struct.unpack_from(f"<{n}I", raw, len(raw) - 4 - 4 * n)

    @staticmethod
    def _entries(raw: bytes, at: int, end: int) -> Iterator[tuple[bytes, bytes]]:
        key = b""
        while at < end:
            shared, rest, size = ENTRY.unpack_from(raw, at)
            at += ENTRY.size
            key = key[:shared] + raw[at : at + rest]
            at += rest
            yield key, raw[at : at + size]
            at += size

    def items(self) -> Iterator[tuple[bytes, bytes]]:
        for i in range(len(self.index)):
            raw, restarts = self._block(i)
            yield from self._entries(raw, 0, len(raw) - 4 - 4 * len(restarts))

    def may_hold(self, key: bytes) -> bool:
        return all(self.bloom[i >> 3] >> (i & 7) & 1 for i in bloom_bits(key, self.n_bits))

    def get(self, key: bytes) -> list[bytes]:
        """Every value of the key."""
        found: list[bytes] = []
        if not self.index or not self.may_hold(key):
            return found
        for i in range(max(0, bisect_left(self.firsts, key) - 1), bisect_right(self.firsts, key)):
            raw, restarts = self._block(i)
            low, high = 0, len(restarts)
            while low < high:  # the last restart whose key is below the one sought
                middle = (low + high) // 2
                if next(self._entries(raw, restarts[middle], len(raw)))[0] < key:
                    low = middle + 1
                else:
                    high = middle
            for k, value in self._entries(raw, restarts[max(0, low - 1)], len(raw) - 4 - 4 * len(restarts)):
                if k > key:
                    break
                if k == key:
                    found.append(value)
        return found
