"""Word graphs of texts, packed, a slice of texts at a time and in columns of numbers."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Characters of text that are made graphs at once; one longer row makes a slice of its own.
SLICE = 1 << 20
_WORD = re.compile("[a-z]+")


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Array, list[list[str]]]]:
    for b in batches:
        ids, start, held, own = b.column("gid"), 0, 0, []
        for row in range(b.num_rows):
            texts = [t for t in b.column("texts")[row].as_py() or [] if t]
            n = sum(map(len, texts))
            if held and held + n > SLICE:
                yield ids.slice(start, row - start), own
                start, held, own = row, 0, []
            held += n
            own.append(texts)
        if own:
            yield ids.slice(start), own


def _lists(first: np.ndarray, columns: dict[str, pa.Array]) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(first, pa.int32()), pa.StructArray.from_arrays(list(columns.values()), list(columns)))


def packed_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """gid, vs, es of rows (gid, lower-case texts): words in order are vertices from 1, neighbours within a text edges."""
    for ids, rows in _slices(batches):
        words, sizes, owner = [], [], []
        for row, texts in enumerate(rows):
            for text in texts:
                found = _WORD.findall(text)
                words += found
                sizes.append(len(found))
                owner.append(row)
        if len(words) < 2:
            continue
        coded = pa.array(words, pa.string()).dictionary_encode()
        names = coded.dictionary
        order = pc.sort_indices(names).to_numpy()
        n, rank = len(names), np.empty(len(names), np.int64)
        rank[order] = np.arange(n)
        names, code = names.take(pa.array(order)), rank[coded.indices.to_numpy()]
        text = np.repeat(np.arange(len(sizes)), sizes)
        pair = np.flatnonzero((text[1:] == text[:-1]) & (code[1:] != code[:-1]))
        row = np.array(owner, np.int64)[text[pair]] * n
        ends, count = np.unique((row + np.minimum(code[pair], code[pair + 1])) * n + np.maximum(code[pair], code[pair + 1]), return_counts=True)
        a, b = ends // n, ends % n
        row = a // n
        vertex = np.unique(np.concatenate((a, row * n + b)))
        first = np.searchsorted(vertex, np.arange(len(rows) + 1) * n)
        at = lambda key, first=first, vertex=vertex, row=row: pa.array(np.searchsorted(vertex, key) - first[row] + 1, pa.int64())
        length = pc.binary_length(names).to_numpy()
        longest = np.maximum(length[a % n], length[b])
        label = pa.array(["S", "M", "L"]).take(pa.array((longest > 4).astype(np.int8) + (longest > 8)))
        es = {"src": at(a), "dst": at(row * n + b), "elabel": label, "eweight": pa.array(count.astype(float))}
        vid = np.arange(len(vertex)) - np.repeat(first[:-1], np.diff(first)) + 1
        word = vertex % n
        vs = {"vid": pa.array(vid, pa.int64()), "vlabel": pc.utf8_slice_codeunits(names, 0, 1).take(pa.array(word)), "vweight": pa.array(length[word].astype(float))}
        hit = np.flatnonzero(np.diff(first))  # a text without neighbours is no graph
        ends_of = lambda starts, hit=hit: np.append(starts[hit], starts[-1])
        links = np.searchsorted(row, np.arange(len(rows) + 1))
        yield pa.RecordBatch.from_arrays([ids.take(pa.array(hit)), _lists(ends_of(first), vs), _lists(ends_of(links), es)], ["gid", "vs", "es"])
