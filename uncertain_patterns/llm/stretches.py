"""Texts cut at white space, with each distinct stretch looked at once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 4 << 20


def slices(batch: pa.RecordBatch, column: int) -> Iterator[pa.RecordBatch]:
    """``batch`` in pieces whose texts have ``SLICE_BYTES`` together, or one text that has more at their end."""
    if not batch.num_rows:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    piece = (np.cumsum(sizes) - sizes) // SLICE_BYTES
    starts = np.flatnonzero(np.r_[True, np.diff(piece) != 0])
    for lo, hi in zip(starts.tolist(), [*starts[1:].tolist(), batch.num_rows]):
        yield batch.slice(lo, hi - lo)


def numbered(texts: list[str] | pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Distinct stretches, the number of the one at each place of all texts, and where each text starts (and the end).

    White space is that of ``str.split``; where a text starts or ends with it, there is an empty stretch.  Null is an empty text.
    """
    column = texts.cast(pa.large_string()) if isinstance(texts, pa.Array) else pa.array(texts, pa.large_string())
    cut = pc.utf8_split_whitespace(pc.fill_null(column, ""))
    coded = cut.values.dictionary_encode()
    return coded.dictionary.to_pylist(), coded.indices.to_numpy(zero_copy_only=False), cut.offsets.to_numpy()
