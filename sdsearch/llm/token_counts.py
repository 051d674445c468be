"""Token counts by the public libraries: Arrow functions that return lengths only.

Rows are encoded in batches of about equal bytes, and a long text is split where no pre-token can span the cut, so
that the memory of a batch is bounded by its bytes whatever the texts' lengths.

Defined results: null and empty texts have 0 bytes and 0 tokens; repeated rows are counted one by one; a null doc_id
stays null; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import os
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices, texts_of

#: Bytes of text given to the library at once, and code points from which a text is split.
BATCH_BYTES, LONG_TEXT = 1 << 20, 1 << 16
#: No pre-token of a byte-level vocabulary goes on from a visible character to white space.
_SAFE_BYTE_LEVEL = re.compile(r"(?<=[!-~])(?= [A-Za-z])")
#: A single space between letters: the next part gets its word mark from the library itself.
_SAFE_PIECES = re.compile(r"(?<=[A-Za-z,.]) (?=[A-Za-z])")


def split_safely(text: str, limit: int = LONG_TEXT, pattern: re.Pattern = _SAFE_BYTE_LEVEL) -> list[str]:
    """Parts of at least `limit` code points, cut at the first safe place after it; the last may be shorter."""
    parts, start = [], 0
    while len(text) - start > limit and (m := pattern.search(text, start + limit)):
        parts.append(text[start : m.start()])
        start = m.end()
    return [*parts, text[start:]]


@functools.cache
def counter(vocabulary: str) -> Callable[[list[str]], list[int]]:
    """Lengths of texts under a .json file of tokenizers or a .model file of sentencepiece."""
    if vocabulary.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=vocabulary)
        encode, pattern = lambda texts: map(len, model.encode(texts, num_threads=1)), _SAFE_PIECES
    else:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        own = Tokenizer.from_file(vocabulary)
        own.no_truncation()
        own.no_padding()
        encode, pattern = lambda texts: map(len, own.encode_batch_fast(texts, add_special_tokens=False)), _SAFE_BYTE_LEVEL

    def count(texts: list[str]) -> list[int]:
        totals, parts, owners, held = [0] * len(texts), [], [], 0

        def flush() -> None:
            nonlocal parts, owners, held
            for k, n in zip(owners, encode(parts), strict=True):
                totals[k] += n
            parts, owners, held = [], [], 0

        for k, text in enumerate(texts):
            for part in split_safely(text, pattern=pattern) if len(text) > LONG_TEXT else [text]:
                size = len(part) if part.isascii() else len(part.encode())
                if held and held + size > BATCH_BYTES:
                    flush()
                parts.append(part)
                owners.append(k)
                held += size
        flush()
        return totals

    return count


def count_tokens(docs: DataFrame, vocabulary: str, limit: int = 1024, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit (n_tokens > limit) of each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(vocabulary)
        for b in slices(batches):
            text = b.column("text")
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pc.cast(pc.binary_length(text), pa.int64()), pa.array(count(text.to_pylist()), pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    counted = texts_of(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > F.lit(limit))
