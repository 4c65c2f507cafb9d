"""Word streams of whole Arrow batches, without a Python loop over words."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def large_strings(column) -> pa.Array:
    """A text column as one array with 64-bit offsets; nulls become empty texts."""
    column = pa.array(column) if not isinstance(column, (pa.Array, pa.ChunkedArray)) else column
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    # A slice keeps its first offset; some kernels take that for 0, so the text is laid out anew from 0.
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset:column.offset + len(column) + 1] if len(column) else np.zeros(1, dtype=np.int64)
    body = column.buffers()[2] if len(column) else None
    body = body.slice(int(offsets[0]), int(offsets[-1] - offsets[0])) if body is not None else pa.py_buffer(b"")
    return pa.LargeStringArray.from_buffers(len(column), pa.py_buffer(np.ascontiguousarray(offsets - offsets[0])), body)


def split_words(texts: pa.Array) -> tuple[np.ndarray, pa.Array, np.ndarray]:
    """(codes, distinct words, offsets): word codes of all texts laid end to end, with the place where each text
    starts.  Words are the runs between ASCII white space."""
    lists = pc.ascii_split_whitespace(texts)
    flat, offsets = lists.flatten(), lists.offsets.to_numpy().astype(np.int64)
    offsets = offsets - offsets[0]
    coded = flat.dictionary_encode()
    codes = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
    words = coded.dictionary
    empty = pc.index(words, pa.scalar("", words.type)).as_py() if len(words) else -1
    if empty >= 0:  # white space at either end gives an empty word
        keep = codes != empty
        before = np.concatenate([[0], np.cumsum(keep)])
        codes, offsets = codes[keep], before[offsets]
    return codes, words, offsets


def letters_only(texts: pa.Array, digits: bool = False) -> pa.Array:
    """Lower case, everything but letters (and digits) turned into single blanks."""
    return pc.replace_substring_regex(pc.utf8_lower(texts), r"[^\pL\pN]+" if digits else r"[^\pL]+", " ")


def rebatch(batches, most_chars: int = 4_000_000):
    """Batches cut so that each holds a bounded amount of text; one very long text stands alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        total, start = 0, 0
        for i, n in enumerate(sizes):
            if total and total + n > most_chars:
                yield batch.slice(start, i - start)
                total, start = 0, i
            total += int(n)
        yield batch.slice(start)
