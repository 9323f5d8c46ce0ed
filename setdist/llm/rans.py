"""Static range asymmetric numeral system over token ids: one frequency table for all blocks,
interleaved lanes inside a block, checkpoints to start decoding part-way, and checksums.

A block is its header, the checkpoints, then 32-bit words in decoding order. Lanes hold 64-bit
states in [2^31, 2^63) and give or take one word at a step."""

from __future__ import annotations

import struct
import zlib

import numpy as np

MAGIC, LANES, BITS, EVERY = b"SRB1", 2048, 20, 128
_HEAD = struct.Struct("<4sHHIIIII")
_LOW = np.uint64(1 << 31)
_MASK32, _32 = np.uint64(0xFFFFFFFF), np.uint64(32)


class Table:
    """Frequencies scaled to 2^bits in all, at least 1 for each id that occurs. The vocabulary must
    have fewer ids than slots."""

    def __init__(self, ids, counts, bits: int = BITS):
        order = np.argsort(np.asarray(ids, dtype=np.int64), kind="stable")
        ids, counts = np.asarray(ids, dtype=np.int64)[order], np.asarray(counts, dtype=np.float64)[order]
        if len(ids) == 0:
            ids, counts = np.array([0]), np.array([1.0])
        if len(ids) >= 1 << bits:
            raise ValueError(f"{len(ids)} ids don't fit a table of 2^{bits} slots")
        room = (1 << bits) - len(ids)
        scaled = 1 + np.floor(counts / counts.sum() * room).astype(np.int64)
        scaled[int(np.argmax(counts))] += (1 << bits) - int(scaled.sum())
        self.bits, self.ids, self.scaled = bits, ids, scaled
        self.crc = zlib.crc32(ids.astype("<u4").tobytes() + scaled.astype("<u4").tobytes() + bytes([bits]))
        top = int(ids.max()) + 1
        self.freq, self.base = np.zeros(top, np.uint64), np.zeros(top, np.uint64)
        self.freq[ids] = scaled.astype(np.uint64)
        self.base[ids] = (np.cumsum(scaled) - scaled).astype(np.uint64)
        self.filler = int(ids[int(np.argmax(counts))])
        self._slots = None

    @property
    def slots(self):
        if self._slots is None:
            self._slots = np.repeat(self.ids, self.scaled).astype(np.uint32)
        return self._slots


def encode(ids: np.ndarray, table: Table, lanes: int = LANES, every: int = EVERY) -> bytes:
    ids = np.asarray(ids, dtype=np.uint32)
    n, steps = len(ids), -(-len(ids) // lanes)
    grid = np.full(steps * lanes, table.filler, np.uint32)
    grid[:n] = ids
    grid = grid.reshape(steps, lanes)
    if n and (int(ids.max()) >= len(table.freq) or not table.freq[ids].all()):
        raise ValueError("an id is not in the frequency table")
    state = np.full(lanes, _LOW, np.uint64)
    up, bits = np.uint64(63 - table.bits), np.uint64(table.bits)
    words: list[np.ndarray] = [None] * steps
    marks = {}
    for t in range(steps - 1, -1, -1):
        f = table.freq[grid[t]]
        over = state >= (f << up)
        words[t] = (state[over] & _MASK32).astype("<u4")
        np.right_shift(state, _32, out=state, where=over)
        q = state // f
        state = (q << bits) + (state - q * f) + table.base[grid[t]]
        if t % every == 0:
            marks[t] = state.copy()
    sizes = np.cumsum([0, *map(len, words)])
    body = b"".join(struct.pack("<II", t, sizes[t]) + marks[t].astype("<u8").tobytes() for t in sorted(marks))
    payload = body + b"".join(w.tobytes() for w in words)
    return _HEAD.pack(MAGIC, lanes, table.bits, n, len(marks), table.crc, zlib.crc32(ids.astype("<u4").tobytes()), zlib.crc32(payload)) + payload


def mark_of(block: bytes, position: int) -> int:
    """The last checkpoint at or before an id's position."""
    _, lanes, _, n, n_marks, *_ = _HEAD.unpack_from(block)
    return min(position // (lanes * EVERY), n_marks - 1) if n_marks else 0


def start_of(block: bytes, mark: int) -> int:
    """The position of the first id after a checkpoint."""
    _, lanes, _, _, n_marks, *_ = _HEAD.unpack_from(block)
    return lanes * struct.unpack_from("<I", block, _HEAD.size + mark * (8 + 8 * lanes))[0] if n_marks else 0


def decode(block: bytes, table: Table, first_mark: int = 0, stop: int | None = None) -> np.ndarray:
    """The ids from the given checkpoint on (0: all), up to position `stop` if it is given. Raises ValueError
    if a checksum differs."""
    magic, lanes, bits, n, n_marks, table_crc, ids_crc, crc = _HEAD.unpack_from(block)
    payload = memoryview(block)[_HEAD.size :]
    if magic != MAGIC or bits != table.bits or table_crc != table.crc:
        raise ValueError("the block is of another format or frequency table")
    if zlib.crc32(payload) != crc:
        raise ValueError("the block's checksum differs")
    last = n if stop is None else min(n, stop)
    steps, size = -(-last // lanes), 8 + 8 * lanes
    if not n:
        return np.zeros(0, np.uint32)
    first, at = struct.unpack_from("<II", payload, first_mark * size)
    state = np.frombuffer(payload, "<u8", lanes, first_mark * size + 8).astype(np.uint64)
    words = np.frombuffer(payload, "<u4", offset=n_marks * size)
    out = np.empty((max(0, steps - first), lanes), np.uint32)
    low, shift, slots = np.uint64((1 << bits) - 1), np.uint64(bits), table.slots
    for t in range(steps - first):
        slot = state & low
        ids = slots[slot]
        out[t] = ids
        state = table.freq[ids] * (state >> shift) + slot - table.base[ids]
        under = np.flatnonzero(state < _LOW)
        state[under] = (state[under] << _32) | words[at : at + len(under)].astype(np.uint64)
        at += len(under)
    got = out.reshape(-1)[: max(0, last - first * lanes)]
    if not first_mark and last == n and zlib.crc32(got.astype("<u4").tobytes()) != ids_crc:
        raise ValueError("the decoded ids' checksum differs")
    return got
