"""Byte-level BPE by a pair occurrence index, and its inverse.

Per partition slice the distinct new pre-tokens are laid end to end in one array of symbols. An index maps each
mergeable pair to all of its positions there; active ranks are taken in ascending order, every live occurrence of a
rank is merged at once, and only the lists of the pairs that arise beside the merged places are extended. Encoded
pre-tokens are kept for the rest of the task, so that the array only holds words not met before.

Defined results: a null or empty text has no token and decodes to the empty text; repeated rows are encoded one by
one; a null doc_id stays null; other columns of the input are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import json
from array import array
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import slices, texts_of

#: Distinct pre-tokens kept in a worker; beyond it the memory starts anew (results don't depend on it).
KEPT_WORDS = 300_000
_NONE = np.iinfo(np.int64).max
_STRIDE = 1 << 20
#: Places of a rank up to which they are handled one by one, and words whose symbols are in one array.
_FEW, _TOGETHER = 8, 50_000

#: Texts of these characters only are cut by our own pattern; others by the library's splitter, whose Unicode tables rule.
_PLAIN = regex.compile(r"[^\t\n\r\x20-\x7e\xa1-įı-ɏ]")
_WORDS = regex.compile(r"'(?:s|t|re|ve|m|ll|d)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in byte-level vocabularies."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


def _once(places: np.ndarray) -> np.ndarray:
    """Sorted, each once; a stable sort only merges what is in runs already."""
    places = np.sort(places, kind="stable")
    return places[np.append(True, places[1:] != places[:-1])] if len(places) > 1 else places


class PairIndexEncoder:
    """Ids of pre-tokens under a vocabulary and ranked merges. suffix: appended to the last symbol of each word."""

    def __init__(self, vocab: dict[str, int], merges: list, suffix: str = ""):
        letters = byte_letters()
        self.first = np.array([vocab[x] for x in letters], np.int64)
        self.last = np.array([vocab[x + suffix] for x in letters], np.int64)
        pairs = [x.split(" ") if isinstance(x, str) else x for x in merges]
        self.left = np.array([vocab[a] for a, _ in pairs], np.int64)
        self.right = np.array([vocab[b] for _, b in pairs], np.int64)
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int64)
        keys = self.left * _STRIDE + self.right
        self.rank_of = np.argsort(keys, kind="stable")
        self.keys = np.append(keys[self.rank_of], _NONE)
        self.rank_of = np.append(self.rank_of, 0)
        self.rank_by_key = dict(zip(keys.tolist(), range(len(keys)), strict=True))
        self.parts = list(zip(self.left.tolist(), self.right.tolist(), self.made.tolist(), strict=True))

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = np.where((a >= 0) & (b >= 0), a * _STRIDE + b, -1)
        at = np.searchsorted(self.keys, key)
        return np.where(self.keys[at] == key, self.rank_of[at], _NONE)

    def encode(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """All ids in order, and where each word's begin (one more entry than words)."""
        parts = [self._encode(words[k : k + _TOGETHER]) for k in range(0, len(words), _TOGETHER)]
        shifts = np.cumsum([0, *(len(ids) for ids, _ in parts)])
        return np.concatenate([np.zeros(0, np.int64), *(ids for ids, _ in parts)]), np.concatenate([np.zeros(1, np.int64), *(cuts[1:] + s for (_, cuts), s in zip(parts, shifts, strict=False))])

    def _encode(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        raw = np.frombuffer(b"".join(words), np.uint8)
        begins = np.cumsum(sizes + 1) - sizes  # a separator stands before each word, and one at the end
        owner = np.repeat(np.arange(len(words)), sizes)
        places = np.arange(len(raw)) + owner + 1
        sym = np.full(len(raw) + len(words) + 1, -1, np.int64)
        sym[places] = self.first[raw]
        full = sizes > 0
        tails = (begins + sizes - 1)[full]
        sym[tails] = self.last[raw[np.cumsum(sizes)[full] - 1]]
        nxt, prv = np.arange(1, len(sym) + 1), np.arange(-1, len(sym) - 1)
        index: dict[int, list] = {}  # of single places and of arrays of them
        heap: list[int] = []
        by_key, parts = self.rank_by_key, self.parts

        def note(at: np.ndarray) -> None:
            """Adds the pairs that begin at these distinct places to the index."""
            r = self.ranks(sym[at], sym[nxt[at]])
            at, r = at[r != _NONE], r[r != _NONE]
            if not len(at):
                return
            order = np.argsort(r, kind="stable")
            at, r = at[order], r[order]
            cuts = np.append(0, np.flatnonzero(np.diff(r)) + 1)
            for rank, a, b in zip(r[cuts].tolist(), cuts.tolist(), np.append(cuts[1:], len(r)).tolist(), strict=True):
                own = at[a:b].tolist() if b - a <= _FEW else [at[a:b]]
                if rank in index:
                    index[rank] += own
                else:
                    index[rank] = own
                    heapq.heappush(heap, rank)

        def merge_few(rank: int, places: list[int]) -> None:
            """The same as below, a place at a time: most ranks have few."""
            left, right, made = parts[rank]
            for p in places:
                t = nxt.item(p)
                if sym.item(p) != left or sym.item(t) != right:
                    continue
                a, b = prv.item(p), nxt.item(t)
                sym[p], sym[t] = made, -2
                nxt[p], prv[b] = b, p
                for q, x, y in ((a, sym.item(a), made), (p, made, sym.item(b))):
                    if x >= 0 and y >= 0 and (r := by_key.get(x * _STRIDE + y)) is not None:
                        if r in index:
                            index[r].append(q)
                        else:
                            index[r] = [q]
                            heapq.heappush(heap, r)

        note(places)
        while heap:
            rank = heapq.heappop(heap)
            lists = index.pop(rank)
            if len(lists) <= 2 * _FEW and all(type(x) is int for x in lists):
                merge_few(rank, sorted(lists))
                continue
            at = lists[0] if len(lists) == 1 else _once(np.concatenate([np.atleast_1d(x) for x in lists]))
            to = nxt[at]
            live = (sym[at] == self.left[rank]) & (sym[to] == self.right[rank])
            at, to = at[live], to[live]
            if self.left[rank] == self.right[rank] and len(at) > 1:  # of overlapping places the leftmost win
                fresh = np.append(True, at[1:] != to[:-1])
                runs = np.flatnonzero(fresh)
                odd = (np.arange(len(at)) - np.repeat(runs, np.diff(np.append(runs, len(at))))) % 2
                at, to = at[odd == 0], to[odd == 0]
            if not len(at):
                continue
            after = nxt[to]
            sym[at], sym[to] = self.made[rank], -2
            nxt[at], prv[after] = after, at
            beside = _once(np.concatenate((at, prv[at])))
            note(beside[sym[beside] >= 0])
        alive = sym >= 0
        ends = np.cumsum(alive)
        return sym[alive], np.append(0, ends[begins + sizes - 1])


class ByteBpe:
    """A byte-level vocabulary file of the tokenizers library: encoding by pair index, decoding by byte tables."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.encoder = PairIndexEncoder(spec["model"]["vocab"], spec["model"]["merges"])
        back = {x: b for b, x in enumerate(byte_letters())}
        self.bytes_of = {i: bytes(back[x] for x in s) for s, i in spec["model"]["vocab"].items()}
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.bytes_of |= {i: s.encode() for s, i in self.special.items()}
        self.special_split = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.forget()

    def forget(self) -> None:
        self.code = defaultdict()
        self.code.default_factory = self.code.__len__
        self.ids: list[np.ndarray] = []
        self.id_text: list[str] = []
        self.raw: list[bytes] = []

    def split(self, text: str) -> list[str]:
        """Pre-tokens of a text without special strings."""
        if not _PLAIN.search(text):
            return _WORDS.findall(text)
        from tokenizers.pre_tokenizers import ByteLevel

        return [text[a:b] for _, (a, b) in ByteLevel(add_prefix_space=False).pre_tokenize_str(text)]

    def pieces(self, text: str) -> list[str]:
        """Pre-tokens; a special string comes as a pair, which no pre-token is."""
        if self.special_split is None or not self.special_split.search(text):
            return self.split(text)
        out: list[str] = []
        for part in self.special_split.split(text):
            out += [("special", part)] if part in self.special else self.split(part)  # type: ignore[list-item]
        return out

    def learn(self) -> None:
        """Encodes the words that got a code since the last call."""
        new = list(self.code)[len(self.ids) :] if len(self.code) > len(self.ids) else []
        words = [b"" if isinstance(w, tuple) else w.encode() for w in new]
        flat, cuts = self.encoder.encode(words)
        for k, w in enumerate(new):
            ids = np.array([self.special[w[1]]]) if isinstance(w, tuple) else flat[cuts[k] : cuts[k + 1]]
            listed = ids.tolist()
            self.ids.append(ids)
            self.id_text.append(",".join(map(str, listed)))
            self.raw.append(b"".join(map(self.bytes_of.__getitem__, listed)))

    def codes(self, texts: list[str]) -> list[array]:
        """Each text as codes of pre-tokens, all of them encoded."""
        if len(self.code) > KEPT_WORDS:
            self.forget()
        out = [array("i", map(self.code.__getitem__, self.pieces(t))) for t in texts]
        self.learn()
        return out

    def encode(self, text: str) -> list[int]:
        return [i for c in self.codes([text])[0] for i in self.ids[c].tolist()]

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")


@functools.cache
def coder(path: str) -> ByteBpe:
    """One coder a worker."""
    return ByteBpe(path)


def encode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids: the whole token list of each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(vocabulary)
        for b in slices(batches):
            ids = [[i for k in codes for i in c.ids[k].tolist()] for codes in c.codes(b.column("text").to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return texts_of(docs, id_col, text_col).mapInArrow(run, "doc_id long, ids array<int>")


def decode(tokens: DataFrame, vocabulary: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """doc_id, text: the inverse of `encode`; null id lists give the empty text, unfinished characters U+FFFD."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(vocabulary)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([c.decode(x or []) for x in b.column("ids").to_pylist()], pa.string())], ["doc_id", "text"])

    from pyspark.sql import functions as F

    return tokens.select(F.col(id_col).alias("doc_id"), F.col(ids_col).alias("ids")).mapInArrow(run, "doc_id long, text string")


def digests(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of a round trip, without sending the ids through Spark."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(vocabulary)
        for b in slices(batches):
            counts, ids_hash, text_hash = [], [], []
            for codes in c.codes(b.column("text").to_pylist()):
                listed = ",".join(map(c.id_text.__getitem__, codes))
                back = b"".join(map(c.raw.__getitem__, codes)).decode("utf-8", "replace").encode()
                counts.append(listed.count(",") + 1 if listed else 0)
                ids_hash.append(hashlib.sha256(listed.encode()).hexdigest())
                text_hash.append(hashlib.sha256(back).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(counts, pa.int64()), pa.array(ids_hash, pa.string()), pa.array(text_hash, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return texts_of(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
