"""Canonical Huffman codes of at most 16 bits, written and read with array operations.

Symbols are coded in chunks whose bit offsets are stored, so that decoding advances all chunks one symbol at a time.
"""

from __future__ import annotations

import heapq
import struct

import numpy as np

LONGEST, CHUNK = 16, 512
#: Values whose bits are laid out at a time.
PART = 1 << 15


def lengths_of(counts: np.ndarray) -> np.ndarray:
    """Code lengths by symbol place; counts are flattened until no length is over LONGEST."""
    if len(counts) == 1:
        return np.array([0], np.uint8)
    counts = counts.astype(np.int64)
    while True:
        heap = [(int(c), i) for i, c in enumerate(counts)]
        heapq.heapify(heap)
        parent, nxt = {}, len(counts)
        while len(heap) > 1:
            a, b = heapq.heappop(heap), heapq.heappop(heap)
            parent[a[1]] = parent[b[1]] = nxt
            heapq.heappush(heap, (a[0] + b[0], nxt))
            nxt += 1
        depth = np.zeros(nxt, np.int64)
        for i in range(nxt - 2, -1, -1):
            depth[i] = depth[parent[i]] + 1
        if depth[: len(counts)].max() <= LONGEST:
            return depth[: len(counts)].astype(np.uint8)
        counts = (counts + 1) // 2


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes in order of length and place."""
    order = np.lexsort((np.arange(len(lengths)), lengths))
    codes, code, last = np.zeros(len(lengths), np.int64), 0, 0
    for i in order:
        code <<= int(lengths[i]) - last
        last = int(lengths[i])
        codes[i] = code
        code += 1
    return codes


def pack_bits(values: np.ndarray, lengths: np.ndarray) -> bytes:
    """The low bits of each value, as many as its length, highest first; a part of the values at a time."""
    out, rest = [], np.array([], np.uint8)
    for i in range(0, len(values), PART):
        own, size = values[i : i + PART].astype(np.uint64), lengths[i : i + PART].astype(np.int64)
        total = int(size.sum())
        owner = np.repeat(np.arange(len(own), dtype=np.int32), size)
        shift = (np.cumsum(size)[owner] - 1 - np.arange(total)).astype(np.uint64)
        bits = np.concatenate([rest, ((own[owner] >> shift) & np.uint64(1)).astype(np.uint8)])
        full = len(bits) // 8 * 8
        out.append(np.packbits(bits[:full]).tobytes())
        rest = bits[full:]
    return b"".join([*out, np.packbits(rest).tobytes()])


def unpack_bits(data: bytes, lengths: np.ndarray) -> np.ndarray:
    """The values that pack_bits wrote."""
    out, raw, at = np.zeros(len(lengths), np.uint64), np.frombuffer(data, np.uint8), 0
    for i in range(0, len(lengths), PART):
        size = lengths[i : i + PART].astype(np.int64)
        total = int(size.sum())
        if total:
            bits = np.unpackbits(raw[at // 8 : (at + total + 7) // 8])[at % 8 : at % 8 + total].astype(np.uint64)
            owner = np.repeat(np.arange(len(size), dtype=np.int32), size)
            ends = np.cumsum(size)
            full = np.flatnonzero(size)
            out[i + full] = np.add.reduceat(bits << (ends[owner] - 1 - np.arange(total)).astype(np.uint64), (ends - size)[full])
        at += total
    return out


def encode(symbols: np.ndarray) -> list[bytes]:
    """Sections: alphabet, code lengths, chunk offsets, bits."""
    if not len(symbols):
        return [b"", b"", b"", b""]
    alphabet, place, counts = np.unique(symbols, return_inverse=True, return_counts=True)
    lengths = lengths_of(counts)
    codes = canonical(lengths)
    each = lengths[place].astype(np.int64)
    offsets = (np.cumsum(each) - each)[::CHUNK]
    return [alphabet.astype("<i4").tobytes(), lengths.tobytes(), offsets.astype("<u4").tobytes(), pack_bits(codes[place], each)]


def decode(sections: list[bytes], n: int) -> np.ndarray:
    alphabet, lengths = np.frombuffer(sections[0], "<i4"), np.frombuffer(sections[1], np.uint8)
    if not n:
        return np.array([], np.int32)
    if len(alphabet) == 1:
        return np.full(n, alphabet[0], np.int32)
    codes = canonical(lengths)
    symbol, size = np.zeros(1 << LONGEST, np.int32), np.zeros(1 << LONGEST, np.int64)
    for i, (c, k) in enumerate(zip(codes.tolist(), lengths.tolist(), strict=True)):
        symbol[c << (LONGEST - k) : (c + 1) << (LONGEST - k)] = i
        size[c << (LONGEST - k) : (c + 1) << (LONGEST - k)] = k
    data = np.concatenate([np.frombuffer(sections[3], np.uint8), np.zeros(4, np.uint8)]).astype(np.uint32)
    at = np.frombuffer(sections[2], "<u4").astype(np.int64)
    out = np.zeros((len(at), CHUNK), np.int32)
    for i in range(CHUNK):
        byte = np.minimum(at >> 3, len(data) - 4)
        window = (data[byte] << 16) | (data[byte + 1] << 8) | data[byte + 2]
        look = (window >> (8 - (at & 7)).astype(np.uint32)) & 0xFFFF
        out[:, i] = symbol[look]
        at = at + size[look]
    return alphabet[out.reshape(-1)[:n]]


def header(*numbers: int) -> bytes:
    return struct.pack(f"<{len(numbers)}q", *numbers)
