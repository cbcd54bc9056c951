"""Words of whole Arrow columns of texts as numpy arrays: bounds and 64-bit hashes, without a Python object a word."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text worked on at a time; a longer text is a piece of its own.
PIECE_BYTES = 1_000_000
#: Odd multipliers of the polynomial word hashes; a second one makes 128-bit fingerprints.
BASES = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)
#: Odd multiplier of the polynomial over words.
STEP = 0x5851F42D4C957F2D
SPACES = np.zeros(256, bool)
SPACES[[32, *range(9, 14)]] = True


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective mixing of 64-bit numbers."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_KEPT: dict[int, np.ndarray] = {}


def _powers(base: int, n: int) -> np.ndarray:
    """base**0, base**1, ... modulo 2**64; kept for later pieces."""
    if base not in _KEPT or len(_KEPT[base]) < n:
        out = np.full(max(n, PIECE_BYTES + 1), base, np.uint64)
        out[0] = 1
        _KEPT[base] = np.cumprod(out, dtype=np.uint64)
        if n > 4 * PIECE_BYTES:  # of one long text
            return _KEPT.pop(base)[:n]
    return _KEPT[base][:n]


class Words:
    """Words (maximal runs of bytes other than ASCII white space) of some texts.

    starts, ends: bytes of each word in data; first: number of the first word of each text, and one past the last.
    """

    def __init__(self, texts: pa.Array):
        texts = texts.fill_null("").cast(pa.large_binary())
        n = len(texts)
        offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + n + 1] if n else np.zeros(1, np.int64)
        raw = texts.buffers()[2] if n else None
        self.data = np.frombuffer(raw, np.uint8)[offsets[0] : offsets[-1]] if raw is not None else np.zeros(0, np.uint8)
        self.offsets = offsets - offsets[0]
        inside = ~SPACES[self.data]
        cut = np.zeros(len(self.data) + 1, bool)
        cut[self.offsets] = True
        begins = inside & (np.append(True, ~inside[:-1])[: len(inside)] | cut[:-1])
        stops = inside & (np.append(~inside[1:], True)[: len(inside)] | cut[1:])
        self.starts, self.ends = np.flatnonzero(begins), np.flatnonzero(stops) + 1
        self.first = np.searchsorted(self.starts, self.offsets)

    def __len__(self) -> int:
        return len(self.starts)

    def hashes(self, base: int = BASES[0]) -> np.ndarray:
        n = len(self.data)
        inverse = pow(base, -1, 1 << 64)
        sums = np.append(np.uint64(0), np.cumsum((self.data.astype(np.uint64) + np.uint64(1)) * _powers(base, n), dtype=np.uint64))
        value = (sums[self.ends] - sums[self.starts]) * _powers(inverse, n + 1)[self.starts]
        return mixed(value + (self.ends - self.starts).astype(np.uint64) * np.uint64(0x632BE59BD9B4E019))


def windows(hashes: np.ndarray, first: np.ndarray, k: int, short: bool) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of every k consecutive words of each text, and the bounds of the texts in them.

    short: a text of 1 to k - 1 words has one window, all its words.
    """
    lengths = np.diff(first)
    counts = np.maximum(lengths - k + 1, 0)
    lone = np.flatnonzero((counts == 0) & (lengths > 0)) if short else np.zeros(0, np.int64)
    counts[lone] = 1
    bounds = np.append(0, np.cumsum(counts))
    owner = np.repeat(np.arange(len(lengths)), counts)
    at = np.arange(bounds[-1]) - bounds[owner] + first[:-1][owner]
    rolled = np.zeros(max(len(hashes), k), np.uint64)
    rolled[: len(hashes)] = hashes
    step = np.uint64(STEP)
    whole = rolled[: len(rolled) - k + 1].copy()
    for i in range(1, k):
        whole *= step
        whole += rolled[i : len(rolled) - k + 1 + i]
    out = np.zeros(len(at), np.uint64)
    full = np.ones(len(at), bool)
    full[bounds[lone]] = False
    out[full] = whole[at[full]]
    for i in lone:
        value = 0
        for x in hashes[first[i] : first[i + 1]].tolist():
            value = (value * STEP + x) & 0xFFFFFFFFFFFFFFFF
        out[bounds[i]] = (value + int(lengths[i]) * 0x632BE59BD9B4E019) & 0xFFFFFFFFFFFFFFFF
    return mixed(out), bounds


def pieces(texts: pa.Array) -> Iterator[tuple[int, int]]:
    """Row ranges of about PIECE_BYTES of text."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    sizes = pc.binary_length(texts.fill_null("")).to_numpy(zero_copy_only=False)
    start = size = 0
    for i, x in enumerate(sizes):
        if size and size + x > PIECE_BYTES:
            yield start, i
            start, size = i, 0
        size += int(x)
    if start < len(sizes):
        yield start, len(sizes)


def packed(table: pa.Table) -> bytes:
    """A table as compressed bytes, so that it travels as one value."""
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as writer:
        writer.write_table(table)
    return sink.getvalue().to_pybytes()


def unpacked(blob: bytes) -> pa.Table:
    with pa.ipc.open_stream(pa.BufferReader(blob)) as reader:
        return reader.read_all()


def bundled(**arrays: np.ndarray) -> bytes:
    """Arrays of any lengths as compressed bytes."""
    return packed(pa.table({n: pa.LargeListArray.from_arrays(pa.array([0, len(x)], pa.int64()), pa.array(x)) for n, x in arrays.items()}))


def unbundled(blob: bytes) -> dict[str, np.ndarray]:
    table = unpacked(blob)
    return {n: table[n].chunk(0).values.to_numpy() for n in table.column_names}
