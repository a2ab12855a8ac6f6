"""Rows packed as binary columns, one row for each bucket: compressed, small to shuffle, and numpy reads them back at once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from topgrove.llm.textkit import give_back


def schema(kinds: dict[str, type], key: str = "bucket int") -> str:
    return ", ".join([key, *(f"{c} binary" for c in kinds)])


_CODEC = pa.Codec("zstd", compression_level=1)


def squeezed(x: np.ndarray) -> bytes:
    """Compressed bytes of an array, first bytes of all numbers together, then all second ones, and so on: sorted or small
    numbers share most of theirs."""
    width = x.dtype.itemsize
    raw = x.tobytes() if width == 1 else np.ascontiguousarray(np.ascontiguousarray(x).view(np.uint8).reshape(-1, width).T).tobytes()
    return bytes([width]) + len(raw).to_bytes(8, "little") + _CODEC.compress(raw, asbytes=True)


def restored(x: bytes) -> bytes:
    raw = _CODEC.decompress(x[9:], int.from_bytes(x[1:9], "little"), asbytes=True)
    return raw if x[0] == 1 else np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(x[0], -1).T).tobytes()


def pack(bucket: np.ndarray, columns: dict[str, np.ndarray], name: str = "bucket") -> pa.RecordBatch:
    order = None if (bucket[1:] >= bucket[:-1]).all() else np.argsort(bucket, kind="stable")
    if order is not None:
        bucket = bucket[order]
    cuts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) if len(bucket) else np.zeros(0, np.int64)
    stops = [*cuts[1:].tolist(), *([len(bucket)] if len(bucket) else [])]
    rows = [pa.array(bucket[cuts].astype(np.int32))]
    for x in columns.values():
        if order is not None:
            x = x[order]
        rows.append(pa.array([squeezed(x[a:b]) for a, b in zip(cuts.tolist(), stops, strict=True)], pa.binary()))
    return pa.RecordBatch.from_arrays(rows, names=[name, *columns])


def unpack(batches: Iterator[pa.RecordBatch] | list[pa.RecordBatch], kinds: dict[str, type]) -> dict[str, np.ndarray]:
    give_back()
    kept = [b for b in batches if b.num_rows]
    if not kept:
        return {c: np.zeros(0, k) for c, k in kinds.items()}
    whole = pa.Table.from_batches(kept)
    return {c: np.frombuffer(b"".join(map(restored, whole.column(c).to_pylist())), k) for c, k in kinds.items()}
