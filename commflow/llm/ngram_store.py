"""Packed blocks and sorted arrays of n-grams.

A word of a text is a 64-bit number; the dictionary gives it one of 32 bits that
n-grams are made of. Blocks carry n-grams and their counts between tasks; arrays
hold sorted 64-bit keys with values in files that workers map into memory.
"""

from __future__ import annotations

import os
import tempfile

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from commflow.llm.shared import open_store
from commflow.llm.shingles import mixed, text_words

#: Numbers of the mark before and after a text; no word has them but by chance.
BEGIN, END = np.uint64(1 << 16), np.uint64(2 << 16)
STEP = np.uint64(0x9E3779B97F4A7C15)


def text_ids(column: pa.Array) -> Iterator[np.ndarray]:
    """Numbers of the words of each text, its end included."""
    for words in text_words(column):
        yield np.append(words, END)


def keys(columns: list[np.ndarray]) -> np.ndarray:
    """64-bit keys of n-grams given word by word."""
    total = np.full(len(columns[0]), len(columns), np.uint64)
    for x in columns:
        total = mixed((total + x) * STEP)
    return total


def halves(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper 32 bits."""
    return (x & np.uint64(0xFFFFFFFF)).astype(np.uint32), (x >> np.uint64(32)).astype(np.uint32)


def packed(arrays: list) -> bytes:
    """Arrays of numbers below 2**32 as compressed bytes, byte by byte of the numbers."""
    arrays = [np.ascontiguousarray(x, "<u4") for x in arrays]
    raw = b"".join(x.view(np.uint8).reshape(-1, 4).T.tobytes() for x in arrays)
    return np.array([len(arrays), *map(len, arrays)], "<u4").tobytes() + pa.Codec("zstd").compress(raw, asbytes=True)


def unpacked(raw: bytes) -> list[np.ndarray]:
    """The arrays of ``packed``."""
    k = int(np.frombuffer(raw, "<u4", 1)[0])
    sizes = np.frombuffer(raw, "<u4", k, 4).tolist()
    data = np.frombuffer(pa.Codec("zstd").decompress(raw[4 + 4 * k :], 4 * sum(sizes)), np.uint8)
    out, at = [], 0
    for n in sizes:
        out.append(np.ascontiguousarray(data[at : at + 4 * n].reshape(4, n).T).view("<u4").reshape(-1).astype(np.uint32))
        at += 4 * n
    return out


def save(folder: str, name: str, arrays: dict[str, np.ndarray]) -> None:
    """Write arrays as files ``name.field`` of the folder."""
    store, base = open_store(folder)
    store.create_dir(base, recursive=True)
    for field, x in arrays.items():
        with store.open_output_stream(f"{base}/{name}.{field}", compression=None) as out:
            out.write(np.ascontiguousarray(x).data if len(x) else b"")


def mapped(folder: str, name: str, field: str, kind: str) -> np.ndarray:
    """An array of ``save`` as mapped memory, which the process keeps until it needs another folder.

    It hangs on numpy's module, as globals of this package end with a task in workers.
    """
    held = np.__dict__.setdefault("_held_arrays", {})
    if held.get("folder") != folder:
        held.clear()
        held["folder"] = folder
    if (name, field) not in held:
        held[name, field] = _opened(folder, name, field, kind)
    return held[name, field]


def _opened(folder: str, name: str, field: str, kind: str) -> np.ndarray:
    """A mapped array. A store without paths is copied to a local file first."""
    store, base = open_store(folder)
    path = f"{base}/{name}.{field}"
    if kind == "count":  # as wide as its largest number asked for
        kind = f"<u{store.get_file_info(path).size // max(1, store.get_file_info(f'{base}/{name}.key').size // 8) or 8}"
    if store.type_name != "local":
        local = os.path.join(tempfile.gettempdir(), f"{os.path.basename(base)}-{name}.{field}")
        if not os.path.exists(local):
            with store.open_input_stream(path) as source, open(f"{local}.{os.getpid()}", "wb") as out:
                while piece := source.read(16 << 20):
                    out.write(piece)
            os.replace(f"{local}.{os.getpid()}", local)
        path = local
    return np.memmap(path, kind, "r") if os.path.getsize(path) else np.empty(0, kind)


def narrow(x: np.ndarray) -> np.ndarray:
    """Counts in four bytes each where they fit."""
    return x.astype("<u4" if not len(x) or x.max() < 1 << 32 else "<u8")


class Arrays:
    """Values by key in sorted arrays of ``parts`` files each."""

    def __init__(self, folder: str, stem: str, names: list[str | None], fields: dict[str, str]):
        self.parts = [name and (mapped(folder, name, "key", "<u8"), [mapped(folder, name, f, k) for f, k in fields.items()]) for name in names]
        self.kinds = ["<u8" if k == "count" else k for k in fields.values()]

    def find(self, key: np.ndarray, part: np.ndarray | None = None) -> list[np.ndarray]:
        """The fields of each key; 0 where it is unknown. Its part is the remainder, if not given."""
        distinct, first, back = np.unique(key, return_index=True, return_inverse=True)
        out = [np.zeros(len(distinct), k) for k in self.kinds]
        part = (distinct % np.uint64(max(1, len(self.parts)))).astype(np.int64) if part is None else part[first]
        by = np.argsort(part, kind="stable")
        ends = np.searchsorted(part[by], np.arange(len(self.parts)), "right").tolist()
        for held, a, b in zip(self.parts, [0, *ends[:-1]], ends, strict=bool(self.parts)):
            mine = by[a:b]
            if held and len(mine) and len(held[0]):
                at = np.minimum(np.searchsorted(held[0], distinct[mine]), len(held[0]) - 1)
                known = held[0][at] == distinct[mine]
                for x, values in zip(out, held[1], strict=True):
                    x[mine[known]] = values[at[known]]
        return [x[back] for x in out]
