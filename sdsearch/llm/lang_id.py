"""Languages by compression: a text belongs to the language whose texts, as a raw-content dictionary of zstandard, let
it be written shortest.

Letters only, in lower case, count. Texts of every length are treated alike: they are cut into blocks, so that they
lean on the dictionary and not on themselves, and each block is compressed whole and again in small windows from each
of its first words, which refines sizes in whole bytes. A text whose best two languages are nearly as good is rejected.

Learning takes a bounded sample: about SAMPLE_ROWS rows of each language by a hash of the id. Their whole texts are
cut into pieces of PIECE bytes, and those of least hash fill the language's dictionary of DICTIONARY bytes, so that
every place of a text is as likely to teach. Only these pieces reach the driver.

Defined results: `und` with score 0, rejected, for null texts, texts without a letter, and when nothing was learned;
repeated rows are judged one by one, pieces that repeat teach once; equal sizes go to the language that sorts first,
rejected; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import pyarrow as pa
import regex
import xxhash
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import remainder, slices

SAMPLE_ROWS, PIECE, DICTIONARY = 800, 256, 128 << 10
#: Bytes of a block and of its windows, words of a block that a window starts from, level of compression, and the margin
#: between the best two languages, as a share of the second's size, up to which a text is rejected.
BLOCK, WINDOW, WINDOWS, LEVEL, MARGIN = 600, 64, 8, 5, 0.02
_OTHER = regex.compile(r"[^\p{L}\p{M}]+")
_LETTER = regex.compile(r"\p{L}")
UNKNOWN = "und"


def letters(text: str | None) -> bytes:
    """Letters, with their marks, in lower case, a space for whatever stands between; nothing if there is no letter."""
    return _OTHER.sub(" ", text).strip().lower().encode() if text and _LETTER.search(text) else b""


@functools.lru_cache(4)
def _compressors(dictionaries: tuple[tuple[str, bytes], ...]) -> list[tuple[str, zstandard.ZstdCompressor]]:
    out = []
    for lang, content in dictionaries:
        d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        d.precompute_compress(level=LEVEL)
        out.append((lang, zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_checksum=False, write_content_size=False, write_dict_id=False)))
    return out


def parts(data: bytes) -> list[bytes]:
    """The blocks of a text's letters, each followed by its windows."""
    out = []
    for at in range(0, len(data), BLOCK):
        block = data[at : at + BLOCK]
        out.append(block)
        space = block.find(b" ")
        for _ in range(WINDOWS):
            if space < 0 or space + 1 == len(block):
                break
            out.append(block[space + 1 : space + 1 + WINDOW])
            space = block.find(b" ", space + 1)
    return out


def classify(text: str | None, dictionaries: tuple[tuple[str, bytes], ...], margin: float = MARGIN) -> tuple[str, float, bool]:
    """(language, score, rejected); the score grows from 0 with the margin between the best two languages."""
    data = letters(text)
    if not data or not dictionaries:
        return UNKNOWN, 0.0, True
    cut = parts(data)
    empty = 9 * len(cut)  # what empty frames take
    sizes = sorted((max(1, sum(len(c.compress(b)) for b in cut) - empty), lang) for lang, c in _compressors(dictionaries))
    if len(sizes) == 1:
        return sizes[0][1], 1.0, False
    gap = 1 - sizes[0][0] / sizes[1][0]
    return sizes[0][1], gap / (gap + 0.02) if gap else 0.0, gap <= margin


def pieces(data: bytes) -> Iterator[bytes]:
    """A text's letters in pieces of whole words, PIECE bytes or a word more each."""
    at = 0
    while at < len(data):
        end = data.find(b" ", at + PIECE)
        end = len(data) if end < 0 else end
        yield data[at:end]
        at = end + 1


def learn(docs: DataFrame, lang_col: str = "lang", id_col: str = "doc_id", text_col: str = "text") -> tuple[tuple[str, bytes], ...]:
    """A dictionary for each language of the rows whose crc32(doc_id) mod 3 is not 1."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    rows = rows.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.coalesce(remainder("doc_id", 3) != 1, F.lit(False)))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return ()
    span = 1 << 30
    bounds = F.create_map(*[F.lit(x) for lang, n in sorted(sizes.items()) for x in (lang, min(span, span * SAMPLE_ROWS // n))])
    chosen = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(span)) < bounds[F.col("lang")])

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            found = {(lang, p) for lang, t in zip(b.column("lang").to_pylist(), b.column("text").to_pylist(), strict=True) for p in pieces(letters(t))}
            langs, held = zip(*sorted(found), strict=True) if found else ((), ())
            order = [xxhash.xxh64_intdigest(p) >> 1 for p in held]
            yield pa.RecordBatch.from_arrays([pa.array(langs, pa.string()), pa.array(held, pa.binary()), pa.array(order, pa.int64())], ["lang", "piece", "o"])

    found = chosen.select("lang", "text").mapInArrow(cut, "lang string, piece binary, o long").distinct()
    least = found.withColumn("n", F.row_number().over(Window.partitionBy("lang").orderBy("o", "piece"))).where(F.col("n") <= DICTIONARY // PIECE)
    texts: dict[str, list[bytes]] = {lang: [] for lang in sizes}
    for r in sorted(least.collect(), key=lambda r: r["n"]):
        texts[r["lang"]].append(bytes(r["piece"]))
    joined = ((lang, b" ".join(texts[lang])[:DICTIONARY]) for lang in sorted(texts))
    return tuple((lang, content) for lang, content in joined if len(content) > 8)


def identify(docs: DataFrame, dictionaries: tuple[tuple[str, bytes], ...], id_col: str = "doc_id", text_col: str = "text", margin: float = MARGIN) -> DataFrame:
    """doc_id, lang_pred, score, rejected."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            found = [classify(t, dictionaries, margin) for t in b.column("text").to_pylist()]
            columns = zip(*found, strict=True) if found else ((), (), ())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array(list(x), k) for x, k in zip(columns, (pa.string(), pa.float64(), pa.bool_()), strict=True))], ["doc_id", "lang_pred", "score", "rejected"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double, rejected boolean")


def predict(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score, rejected."""
    held = F.coalesce(remainder("doc_id", 3) == 1, F.lit(False)).alias("held_out")
    return identify(docs, learn(docs)).select("doc_id", held, "lang_pred", "score", "rejected")


def keep_identified(docs: DataFrame) -> DataFrame:
    """The rows of documents that have a language, unchanged; a rejected text goes.

    The decision is made within one pass over the rows, so that rows of one id can't be mixed up."""
    dictionaries, names = learn(docs), docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            keep = [not classify(t, dictionaries)[2] for t in b.column("text").to_pylist()]
            yield b.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema).select(*names)
