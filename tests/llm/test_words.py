"""Word streams on slices, nulls and odd white space."""

import re

import pyarrow as pa
import pyarrow.compute as pc

from cuberange.llm import words


def test_slices_keep_their_own_text():
    texts = ["é one  Two\t", None, "", " three\n\vfour\x0c", "été È", "x y\u0085z"] * 3
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], ["doc_id", "text"])
    got = []
    for part in words.rebatch([batch.slice(0, 0), batch], most_chars=20):
        arr = words.large_strings(part.column("text"))
        arr.validate(full=True)
        low = pc.ascii_lower(arr)
        low.validate(full=True)
        codes, names, offsets = words.split_words(low)
        names = names.to_pylist()
        got += [[names[c] for c in codes[a:b]] for a, b in zip(offsets[:-1], offsets[1:])]
    def lower(t):
        return "".join(c.lower() if c.isascii() else c for c in t or "")
    want = [[w for w in re.findall(r"[^\x20\x09-\x0D]+", lower(t))] for t in texts]
    assert got == want
    assert len(words.large_strings(pa.array([], pa.string()))) == 0 and words.large_strings(pa.array([None, None], pa.string())).to_pylist() == ["", ""]
