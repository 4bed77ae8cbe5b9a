"""Op 9's sketches take one half of a window's hash; places come from the one sort."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from ecoroute.llm.substring_dedup import Chunk


def test_cells_leave_the_second_half_alone():
    texts = [b"a b c d", b"x b c d y", b"a b c d", b""]
    chunk = Chunk(pa.table({"doc_id": [1, 2, 1, 3], "text": texts}), 3)
    place, many, _ = chunk.cells(2, 10)
    assert "h2" not in vars(chunk)
    found = {(int(h), bool(many[p])) for h, p in zip(chunk.h1, place, strict=True)}
    words = [t.split() for t in texts]
    starts = {}
    for i, ws in zip([1, 2, 1, 3], words, strict=True):
        for k in range(len(ws) - 2):
            starts.setdefault(tuple(ws[k : k + 3]), set()).add(i)
    assert len(found) == len(starts) == len(many) and sorted(m for _, m in found) == sorted(len(x) > 1 for x in starts.values())
    assert len(chunk.h2) == len(chunk.h1) and (np.diff(place[np.argsort(chunk.h1)]) >= 0).all()
