"""Packing documents into training sequences by vector best-fit.

A document's ids, closed by an end id, are cut into pieces only if they are longer than a sequence. Each sequence has
three capacities: tokens, number of pieces, and attention cost (the sum of squared lengths, what attention within
pieces takes). Pieces come longest first; of the open sequences with room in every dimension one is chosen by the
weighted norm of what it would have left (the tightest fit), or by the weighted dot product of piece and remaining room.

Pieces are dealt by a hash into groups of about GROUP pieces, packed apart, so that tasks stay bounded; what groups
leave unfilled (sequences below FILL of their tokens) is packed again together, level by level, until one group's
worth is left. By default only tokens bind, as the fewest sequences are asked for; under THREE every capacity does.

Tokens are those of the tokenizers library. Its splitting and lower-casing are followed directly for texts of plain
Latin letters, where each distinct word is merged once and
remembered; any other text goes to the library whole.

Defined results: a null or empty text is the end id alone, one piece; repeated rows are packed one by one (their
pieces carry the same doc_id); a null doc_id stays null; other columns are ignored; an empty table packs into nothing.
"""

from __future__ import annotations

import functools
import itertools
import json
import os
import zlib
from array import array
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import PairIndexEncoder
from .common import Store, slices, texts_of

#: Pieces packed together, the share of its tokens from which a sequence is left as it is, and levels of repacking.
GROUP, FILL, LEVELS = 12_000, 0.97, 6
#: Bytes of text that are encoded at once, and distinct words whose ids a worker remembers.
SLICE = 5 << 20
KEPT_WORDS = 400_000
#: Bytes of Latin-1 that make a plain text, and of them white space, letters and single marks.
_LATIN1 = bytes([9, 10, 13, *range(0x20, 0x7F), *range(0xA1, 0x100)])
_MARKS = ",.|"
_SIMPLE = bytes(x for x in _LATIN1 if chr(x).isalpha() or chr(x).isspace() or chr(x) in _MARKS)
_BESIDE = [a + b for a in _MARKS for b in _MARKS]
_UNUSUAL = regex.compile(r"[^\t\n\r\x20-\x7e\xa1-įı-ɏ]")
_WORDS = regex.compile(r"'(?:s|t|re|ve|m|ll|d)|\p{L}+|\p{N}|[^\s\p{L}\p{N}]+")


def words_of(text: str) -> list[str] | None:
    """The lower-cased words and marks of a text; None if it has to go to the library whole."""
    if "<|" in text:
        return None
    low = text.lower()
    try:
        raw = text.encode("latin-1")
    except UnicodeEncodeError:
        return None if _UNUSUAL.search(text) else _WORDS.findall(low)
    if not raw.translate(None, _SIMPLE) and not any(x in low for x in _BESIDE):
        for mark in _MARKS:  # letters, and marks that stand alone: setting the marks apart is all there is to do
            if mark in low:
                low = low.replace(mark, f" {mark} ")
        return low.split()
    return None if raw.translate(None, _LATIN1) else _WORDS.findall(low)


@dataclass(frozen=True)
class Limits:
    """Capacities of a sequence and the weights of their shares in choosing one; longest: of a piece (None: tokens)."""

    tokens: int = 4096
    pieces: int = 4096
    attention: float = 4096.0**2
    weights: tuple[float, float, float] = (1.0, 0.05, 0.05)
    rule: str = "norm"  # or "dot"
    longest: int | None = None


#: Pieces of at most 1,024 tokens, twelve of them, and the attention of three of the longest in one sequence.
THREE = Limits(pieces=12, attention=3 * 1024.0**2, longest=1024)


class WordIds:
    """Little-endian 32-bit ids of texts under a vocabulary file whose words stand apart."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.own = Tokenizer.from_file(path)
        self.own.no_truncation()
        self.own.no_padding()
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        self.merger = PairIndexEncoder(model["vocab"], model["merges"], model["end_of_word_suffix"])
        self.forget()

    def forget(self) -> None:
        self.code = defaultdict()
        self.code.default_factory = self.code.__len__
        self.ids: list[bytes] = []

    def whole(self, text: str) -> bytes:
        return np.array(self.own.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def encode(self, texts: list[str]) -> Iterator[bytes]:
        """Words become numbers at once, so that a batch's words aren't held as strings; new ones are merged together."""
        if len(self.code) > KEPT_WORDS:
            self.forget()
        number = self.code.__getitem__
        coded = [None if (found := words_of(t)) is None else array("i", map(number, found)) for t in texts]
        new = list(itertools.islice(self.code, len(self.ids), None))
        flat, cuts = self.merger.encode([w.encode() for w in new])
        data, at = flat.astype("<u4").tobytes(), (4 * cuts).tolist()
        self.ids += [data[a:b] for a, b in zip(at, at[1:], strict=False)]
        ids = self.ids.__getitem__
        for t, codes in zip(texts, coded, strict=True):
            yield self.whole(t) if codes is None else b"".join(map(ids, codes))


@functools.cache
def coder(path: str) -> WordIds:
    return WordIds(path)


def pieces(docs: DataFrame, vocabulary: str, limit: int = 4096, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c, end = coder(vocabulary), np.array([end_id], "<u4").tobytes()
        for b in slices(batches, limit=SLICE):
            rows: list[tuple] = []
            for doc, ids in zip(b.column("doc_id").to_pylist(), c.encode(b.column("text").to_pylist()), strict=True):
                ids += end
                for k, at in enumerate(range(0, len(ids), 4 * limit)):
                    part = ids[at : at + 4 * limit]
                    rows.append((doc, k, at // 4, len(part) // 4, zlib.crc32(part)))
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int32() if k == 1 else pa.int64()) for k, x in enumerate(zip(*rows, strict=True))], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return texts_of(docs, id_col, text_col).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def best_fit(lengths: np.ndarray, limits: Limits = Limits()) -> np.ndarray:
    """The sequence of each item, numbered from 0. Items longer than a sequence are refused."""
    if len(lengths) and (lengths.max() > limits.tokens or float(lengths.max()) ** 2 > limits.attention or limits.pieces < 1):
        raise ValueError("an item exceeds a sequence")
    out = np.empty(len(lengths), np.int64)
    room = np.empty((3, max(1, len(lengths))))
    caps = np.array([limits.tokens, limits.pieces, limits.attention], float)
    share = np.array(limits.weights) / caps**2
    number = np.empty(max(1, len(lengths)), np.int64)
    used, made = 0, 0
    order = np.argsort(-lengths, kind="stable")
    least = float(lengths.min()) if len(lengths) else 0.0
    for k in order.tolist():
        size = float(lengths[k])
        item = np.array([size, 1.0, size * size])
        at = -1
        if used:
            left = room[:, :used] - item[:, None]
            fits = (left >= 0).all(axis=0)
            if fits.any():
                if limits.rule == "dot":
                    at = int(np.argmax(np.where(fits, (share * item) @ room[:, :used], -np.inf)))
                else:
                    at = int(np.argmin(np.where(fits, share @ (left * left), np.inf)))
        if at < 0:
            at, number[used], room[:, used] = used, made, caps
            used, made = used + 1, made + 1
        room[:, at] -= item
        out[k] = number[at]
        if room[0, at] < least or room[1, at] < 1 or room[2, at] < least * least:  # nothing fits any more
            used -= 1
            room[:, at], number[at] = room[:, used], number[used]
    return out


def _packed(rows: DataFrame, level: int, limits: Limits, groups: int) -> DataFrame:
    """Rows (piece id as pid, length) with a sequence, an offset, and the tokens of the sequence."""

    def one(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values(["length", "pid"], ascending=[False, True], kind="stable")
        length = g["length"].to_numpy(np.int64)
        where = best_fit(length, limits)
        order = np.argsort(where, kind="stable")
        g, where, length = g.iloc[order], where[order], length[order]
        ends = np.cumsum(length)
        first = np.flatnonzero(np.append(True, where[1:] != where[:-1]))
        before = (ends - length)[first]
        number = np.cumsum(np.isin(np.arange(len(where)), first)) - 1
        filled = np.bincount(number, weights=length).astype(np.int64)
        return pd.DataFrame({"pid": g["pid"].to_numpy(), "length": length, "sequence_id": (level << 56) + (int(key[0]) << 24) + where, "offset": ends - length - before[number], "filled": filled[number]})

    dealt = rows.withColumn("g", F.pmod(F.xxhash64("pid", F.lit(level)), F.lit(groups)))
    return dealt.groupBy("g").applyInPandas(one, "pid long, length long, sequence_id long, offset long, filled long")


def pack(docs: DataFrame, vocabulary: str, limits: Limits = Limits(), end_id: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece."""
    store = Store(docs.sparkSession, "packing")
    cut = store.put("pieces", pieces(docs, vocabulary, limits.longest or limits.tokens, end_id, id_col, text_col).withColumn("pid", F.monotonically_increasing_id()))
    full = cut.where(F.col("length") == limits.tokens).select("pid", ((F.lit(127) * F.lit(1 << 56).cast("long")) - F.col("pid")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    left, n, done, before = cut.where(F.col("length") < limits.tokens).select("pid", "length"), None, [full], None
    for level in range(1, LEVELS + 1):
        n, was = left.count(), n
        if not n:
            break
        groups = -(-n // GROUP)
        packed = store.put(f"level{level}", _packed(left, level, limits, groups))
        last = groups == 1 or level == LEVELS or (was is not None and n > 0.5 * was)
        closed = packed if last else packed.where(F.col("filled") >= FILL * limits.tokens)
        done.append(closed.select("pid", "sequence_id", "offset"))
        if last:
            break
        left = packed.where(F.col("filled") < FILL * limits.tokens).select("pid", "length")
    places = functools.reduce(DataFrame.unionByName, done)
    return cut.join(places, "pid").select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
