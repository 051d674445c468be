"""Exact duplicates by composable polynomial fingerprints.

A text without white space is hashed chunk by chunk; the chunks' hashes combine by arithmetic that shifts the left
part by the length of the right one. A text of more than HUGE code points is cut into parts that tasks hash apart, and
only the parts' numbers meet again. Fingerprints that occur more than once are marked in a table of bits, whose size
BITS bounds; a second pass over the texts sends on the chunks of those that are marked and no others. Per fingerprint,
length and chunk number, the least and the greatest content must be the same. That is an aggregate with partial
results in each task, so a group of any size is compared as a stream, copies leave a task once, and a text that is
marked by chance is equal to itself. Should contents differ under one fingerprint, the group is parted by SHA-256.

Defined results: null and empty texts are equal to texts of white space only; of equal texts the one with the most
code points stays, then the smallest doc_id (a null id counts as larger than any), then the row of least key; repeated
rows each appear in the result and count in group_size; other columns are ignored; an empty table gives an empty
result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Store, row_key, slices, texts_of

#: Bytes of a chunk; two primes below 2**31 and the base of the polynomials.
CHUNK = 1 << 15
PRIMES = (2147483647, 2147483629)
BASE = 911382323
SPACE = b"\t\n\x0b\x0c\r "
WHOLE = (1 << 62) - 1
#: Code points of a part of a text that is hashed by several tasks, and bits of the table of repeated fingerprints at
#: least and at most (32 MB).
HUGE, LEAST_BITS, BITS = 1 << 20, 1 << 16, 1 << 28


def _powers(prime: int) -> np.ndarray:
    out, p = np.empty(CHUNK, np.int64), 1
    for k in range(CHUNK - 1, -1, -1):
        out[k] = p
        p = p * BASE % prime
    return out


_POWERS = [_powers(p) for p in PRIMES]


def chunk_hash(data: bytes) -> tuple[int, int, int]:
    """(hash, hash, length) of at most CHUNK bytes."""
    x = np.frombuffer(data, np.uint8).astype(np.int64) + 1
    return (*(int(x @ w[CHUNK - len(x) :]) % p for w, p in zip(_POWERS, PRIMES, strict=True)), len(x))


def combine(a: tuple[int, int, int], b: tuple[int, int, int]) -> tuple[int, int, int]:
    """Of the text a followed by the text b."""
    return (*((x * pow(BASE, b[2], p) + y) % p for x, y, p in zip(a, b, PRIMES, strict=False)), a[2] + b[2])


def fingerprint(data: bytes) -> tuple[int, int, int]:
    out = (0, 0, 0)
    for at in range(0, len(data), CHUNK):
        part = chunk_hash(data[at : at + CHUNK])
        out = combine(out, part) if at else part
    return out


_MARKS = "row string, doc_id long, n_points long, n_bytes long, fp long, text_sha256 string"


def _hashed(texts: DataFrame, mask: int) -> DataFrame:
    """The marks of texts that are hashed in one go."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            text, fps, sizes, shas = b.column("text"), [], [], []
            for raw in text.cast(pa.binary()).to_pylist():
                data = raw.translate(None, SPACE)
                h, g, n = fingerprint(data)
                fps.append((h << 31 | g) & mask)
                sizes.append(n)
                shas.append(hashlib.sha256(data).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column("row"), b.column("doc_id"), pc.cast(pc.utf8_length(text), pa.int64()), pa.array(sizes, pa.int64()), pa.array(fps, pa.int64()), pa.array(shas, pa.string())], ["row", "doc_id", "n_points", "n_bytes", "fp", "text_sha256"])

    return texts.select("row", "doc_id", "text").mapInArrow(run, _MARKS)


def _hashed_apart(texts: DataFrame, size: int, mask: int) -> DataFrame:
    """The same of huge texts, whose parts are dealt among tasks; equal rows are hashed once and counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "content"):
            found = [fingerprint(raw.translate(None, SPACE)) for raw in b.column("content").cast(pa.binary()).to_pylist()]
            shifts = [[pow(BASE, n, p) for *_, n in found] for p in PRIMES]
            columns = [*([f[k] for f in found] for k in range(3)), *shifts]
            yield pa.RecordBatch.from_arrays([b.column("row"), b.column("part"), *(pa.array(c, pa.int64()) for c in columns)], ["row", "part", "h", "g", "n", "x", "y"])

    once = texts.groupBy("row").agg(F.count("*").alias("times"), F.first("doc_id").alias("doc_id"), F.first("text").alias("text"))
    whole = once.select("row", "doc_id", "times", F.length("text").cast("long").alias("n_points"), bare_sha256(F.col("text")).alias("text_sha256"))
    cuts = F.posexplode(F.transform(F.sequence(F.lit(0), F.floor((F.length("text") - 1) / size).cast("int")), lambda k: F.substring("text", k * size + 1, F.lit(size)))).alias("part", "content")
    parts = once.select("row", cuts).repartition("row", "part").mapInArrow(run, "row string, part int, h long, g long, n long, x long, y long")
    first = F.struct(*(F.lit(0).cast("long").alias(c) for c in "hgn"))
    step = lambda s, z: F.struct(*(((s[c] * z[w] + z[c]) % F.lit(p)).alias(c) for c, w, p in zip("hg", "xy", PRIMES, strict=True)), (s["n"] + z["n"]).alias("n"))
    whole_hash = parts.groupBy("row").agg(F.aggregate(F.array_sort(F.collect_list(F.struct("part", "h", "g", "n", "x", "y"))), first, step).alias("f"))
    fp = F.shiftleft(F.col("f.h"), 31).bitwiseOR(F.col("f.g")).bitwiseAND(F.lit(mask))
    copies = F.explode(F.sequence(F.lit(1), F.col("times")))
    return whole.join(whole_hash, "row").select("row", "doc_id", "n_points", F.col("f.n").alias("n_bytes"), fp.alias("fp"), "text_sha256", copies.alias("copy")).drop("copy")


def fingerprints(docs: DataFrame, huge: int = HUGE, mask: int = WHOLE) -> DataFrame:
    """row (its key), doc_id, n_points (code points of the original), n_bytes, fp of the text without white space, its SHA-256."""
    keyed = docs.select(row_key(F.col("doc_id"), F.col("text")).alias("row"), "doc_id", "text")
    return _hashed(keyed.where(F.length("text") <= huge), mask).unionByName(_hashed_apart(keyed.where(F.length("text") > huge), huge, mask))


def repeated_bits(repeated: DataFrame) -> np.ndarray:
    """The bits of the fingerprints that occur more than once, in words of 64, a power of two of them."""
    n = repeated.count()
    bits = min(BITS, max(LEAST_BITS, 1 << (16 * n).bit_length()))
    place = F.pmod(F.col("fp"), F.lit(bits))
    word = F.shiftright(place, 6).cast("int").alias("word")
    mask = F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), place.bitwiseAND(F.lit(63)).cast("int"))).alias("mask")
    out = np.zeros(bits >> 6, np.int64)
    found = repeated.groupBy(word).agg(mask).toArrow()
    out[found["word"].to_numpy()] = found["mask"].to_numpy()
    return out.view(np.uint64)


def _marked(fp: int, table: np.ndarray) -> bool:
    at = fp % (len(table) << 6)
    return bool(int(table[at >> 6]) >> (at & 63) & 1)


def _chunks(texts: DataFrame, table: np.ndarray, mask: int) -> DataFrame:
    """fp, n_bytes, part, content: the white-space-free texts of marked fingerprints, in chunks."""
    sent = texts.sparkSession.sparkContext.broadcast(table)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks = sent.value
        for b in slices(batches):
            fps, sizes, parts, contents = [], [], [], []
            for raw in b.column("text").cast(pa.binary()).to_pylist():
                data = raw.translate(None, SPACE)
                h, g, n = fingerprint(data)
                if _marked(fp := (h << 31 | g) & mask, marks):
                    for k, at in enumerate(range(0, len(data), CHUNK)):
                        fps.append(fp)
                        sizes.append(n)
                        parts.append(k)
                        contents.append(data[at : at + CHUNK])
            yield pa.RecordBatch.from_arrays([pa.array(fps, pa.int64()), pa.array(sizes, pa.int64()), pa.array(parts, pa.int64()), pa.array(contents, pa.binary())], ["fp", "n_bytes", "part", "content"])

    return texts.select("text").mapInArrow(run, "fp long, n_bytes long, part long, content binary")


def bare_sha256(text: Column) -> Column:
    """SHA-256 of a text without white space."""
    return F.sha2(F.translate(text, SPACE.decode(), "").cast("binary"), 256)


def _groups(docs: DataFrame, id_col: str, text_col: str, mask: int = WHOLE) -> tuple[DataFrame, DataFrame]:
    """(marks with own: what parts a group whose contents differ; groups by fp, n_bytes, own)."""
    texts = texts_of(docs, id_col, text_col)
    store = Store(texts.sparkSession, "exact-dedup")
    marks = store.put("marks", fingerprints(texts, mask=mask))
    repeated = store.put("repeated", marks.groupBy("fp", "n_bytes").agg(F.count("*").alias("n")).where("n > 1").select("fp"))
    differing = (
        _chunks(texts, repeated_bits(repeated), mask)
        .groupBy("fp", "n_bytes", "part")
        .agg(F.min("content").alias("least"), F.max("content").alias("greatest"))
        .where("least <> greatest")
        .select("fp", "n_bytes", F.lit(True).alias("differs"))
        .distinct()
    )
    differing = store.put("differing", differing)
    own = F.lit("")
    if not differing.isEmpty():
        marks, own = marks.join(differing, ["fp", "n_bytes"], "left"), F.when(F.col("differs"), F.col("text_sha256")).otherwise("")
    marks = marks.withColumn("own", own)
    best = F.min(F.struct((-F.col("n_points")).alias("p"), F.col("doc_id").isNull().alias("u"), F.col("doc_id").alias("d"), F.col("row").alias("r")))
    groups = marks.groupBy("fp", "n_bytes", "own").agg(F.count("*").alias("group_size"), best.alias("best"))
    return marks, store.put("groups", groups.select("fp", "n_bytes", "own", "group_size", F.col("best.d").alias("keep_id"), F.col("best.r").alias("keep_row")))


def duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", mask: int = WHOLE) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row. mask: the bits of fingerprints that count."""
    marks, groups = _groups(docs, id_col, text_col, mask)
    return marks.join(groups, ["fp", "n_bytes", "own"]).select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def keepers(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """row: the key of the row of each group of equal texts that stays."""
    return _groups(docs, id_col, text_col)[1].select(F.col("keep_row").alias("row"))
