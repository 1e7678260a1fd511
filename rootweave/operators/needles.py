"""Which texts hold which of many short strings, in one pass over the bytes of the texts."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

#: Lengths of the windows that are hashed, bytes that are hashed at once, bits of the table of hashes.
WIDTHS, HELD, BITS = (48, 16, 8), 1 << 15, 20
_MIX = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB)]


def hashes(data: np.ndarray, width: int) -> np.ndarray:
    """A hash of each window of so many bytes (a multiple of 8)."""
    n = len(data) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    eights = np.empty(len(data) - 7, np.uint64)
    for k in range(min(8, len(eights))):
        part = data[k:]
        eights[k::8] = part[: len(part) // 8 * 8].view("<u8")
    out = eights[:n] * _MIX[0]
    for k in range(1, width // 8):
        out ^= out >> np.uint64(29)
        out += eights[8 * k : 8 * k + n]
        out *= _MIX[k]
    return out


def finder(needles: list[bytes]) -> Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
    """Function of bytes and the offsets of the texts in them: pairs (text, needle), each once, as two arrays of places."""
    classes, short = {w: defaultdict(list) for w in WIDTHS}, []
    for i, x in enumerate(needles):
        width = next((w for w in WIDTHS if len(x) >= w), 0)
        if width:
            classes[width][int(hashes(np.frombuffer(x[:width], np.uint8), width)[0])].append(i)
        else:
            short.append(i)
    tables = {}
    for width, by in classes.items():
        if by:
            tables[width] = np.zeros(1 << BITS, bool)
            tables[width][np.array(list(by), np.uint64) >> np.uint64(64 - BITS)] = True

    def find(data: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        found = set()
        for width, table in tables.items():
            for at in range(0, len(data) - width + 1, HELD):
                h = hashes(data[at : at + HELD + width - 1], width)
                for k in np.flatnonzero(table[h >> np.uint64(64 - BITS)]).tolist():
                    for i in classes[width].get(int(h[k]), ()):
                        x, begin = needles[i], at + k
                        row = int(np.searchsorted(ends, begin, "right")) - 1
                        if begin + len(x) <= ends[row + 1] and data[begin : begin + len(x)].tobytes() == x:
                            found.add((row, i))
        if short:
            whole = data.tobytes()
            for row in range(len(ends) - 1):
                text = whole[ends[row] : ends[row + 1]]
                found.update((row, i) for i in short if needles[i] in text)
        pairs = np.array(sorted(found), np.int64).reshape(-1, 2)
        return pairs[:, 0], pairs[:, 1]

    return find


def holders(needles: list[tuple[int | None, str]]):
    """For mapInArrow: rows (id, text) in; (src id, dst needle's id) out, once for each row and needle that its text holds."""
    ids, texts = pa.array([i for i, _ in needles], pa.int64()), [x.encode() for _, x in needles]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = finder(texts)
        for batch in batches:
            kept = batch.filter(batch.column(1).is_valid())
            text = kept.column(1).cast(pa.large_binary())
            _, ends, data = text.buffers()
            ends = np.frombuffer(ends, np.int64)[text.offset : text.offset + len(text) + 1] if len(text) else np.zeros(1, np.int64)
            held = np.frombuffer(data, np.uint8)[ends[0] : ends[-1]] if data else np.zeros(0, np.uint8)
            rows, which = find(held, ends - ends[0])
            yield pa.RecordBatch.from_arrays([kept.column(0).take(pa.array(rows)), ids.take(pa.array(which))], ["src", "dst"])

    return run
