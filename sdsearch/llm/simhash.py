"""Near duplicates by SimHash and anchor points of a covering code.

A fingerprint's lower 62 bits are two blocks of 31; of two fingerprints at distance 3 or less, one block differs in
one bit at most. The anchors of a block are the words of the perfect Hamming code of length 31, whose covering radius
is 1: each block has its home anchor within 1, and it is replicated to every anchor within 1 + 1 of it (16 at most).
So a pair that differs by one bit in the block meets at the home of either, and is compared there over all 64 bits.

Only distinct fingerprints take part, with the least document id of each, so copies of a text cost nothing here.
Per task all links found collapse into stars; an anchor with more than MOST rows is parted exactly: two fingerprints
at distance 3 or less agree in one of four parts, which becomes part of the key of a second round. Keys with more than
MOST rows even then are cut into blocks of MOST rows, and each block meets each other in a task of its own. Components then
come from alternating star contractions on stored tables; nothing but counts reaches the driver.

Defined results: a text of fewer words than a shingle is one shingle; null, empty and wordless texts have fingerprint
zero and link as any other; repeated rows appear as often as in the input; a null doc_id stays null and never names a
component unless all ids of it are null; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Store, row_key, slices, texts_of

#: Words of a shingle, seed of its hash, and bits that linked fingerprints may differ by.
WORDS, SEED, DISTANCE = 3, 42, 3
#: Rows of one anchor that are compared at once; larger ones are parted.
MOST = 4096
_BLOCK = (1 << 31) - 1


def shingle_hashes(text: bytes, words: int = WORDS) -> np.ndarray:
    """XXH64 of each run of `words` words, lower-cased in A-Z."""
    found = text.lower().split()
    if not found:
        return np.zeros(0, np.uint64)
    joined, digest = b" ".join(found), xxhash.xxh64_intdigest
    if len(found) <= words:
        return np.array([digest(joined, SEED)], np.uint64)
    ends = list(accumulate((len(w) + 1 for w in found), initial=0))
    return np.array([digest(joined[a : b - 1], SEED) for a, b in zip(ends, ends[words:], strict=False)], np.uint64)


def fingerprint(text: bytes, words: int = WORDS) -> int:
    """Bit b is set if over half of the shingles' hashes have it."""
    h = shingle_hashes(text, words)
    counts = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 14):
        counts += np.unpackbits(h[at : at + (1 << 14)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > len(h), bitorder="little").view(np.uint64)[0]) if len(h) else 0


def fingerprints(docs: DataFrame) -> DataFrame:
    """The columns of docs but text, and fp (the 64 bits as a signed long)."""
    rest = [c for c in docs.columns if c != "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            fps = np.array([fingerprint(t) for t in b.column("text").cast(pa.binary()).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in rest), pa.array(fps, pa.int64())], [*rest, "fp"])

    return docs.mapInArrow(run, docs.drop("text").withColumn("fp", F.lit(0).cast("long")).schema)


_PLACES = np.arange(1, 32)
_MASKS = np.array([sum(1 << (int(p) - 1) for p in _PLACES if p >> k & 1) for k in range(5)], np.uint64)
#: For each syndrome the two-bit changes that lead from a block to an anchor at distance 2.
_PAIRS = np.zeros((32, 15), np.uint64)
for _s in range(1, 32):
    _PAIRS[_s] = [(1 << (i - 1)) | (1 << ((i ^ _s) - 1)) for i in range(1, 32) if i < i ^ _s]


def syndromes(block: np.ndarray) -> np.ndarray:
    out = np.zeros(len(block), np.uint64)
    for k, mask in enumerate(_MASKS):
        out |= (np.bitwise_count(block & mask).astype(np.uint64) & np.uint64(1)) << np.uint64(k)
    return out


def anchors(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(number of the fingerprint, key of the anchor, whether it is the home) of every replica."""
    which, keys, home = [], [], []
    for n, block in enumerate((fp & np.uint64(_BLOCK), fp >> np.uint64(31) & np.uint64(_BLOCK))):
        s, rows, tag = syndromes(block), np.arange(len(fp)), np.uint64(n << 31)
        near = np.where(s > 0, np.uint64(1) << np.where(s > 0, s - np.uint64(1), np.uint64(0)), np.uint64(0))
        which.append(rows)
        keys.append(block ^ near | tag)
        home.append(np.ones(len(fp), bool))
        off = np.flatnonzero(s > 0)
        which.append(np.repeat(off, 15))
        keys.append(((block[off, None] ^ _PAIRS[s[off].astype(np.int64)]) | tag).ravel())
        home.append(np.zeros(15 * len(off), bool))
    return np.concatenate(which), np.concatenate(keys).view(np.int64), np.concatenate(home)


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links of the same components, each from a member to the least member (as signed numbers)."""
    if not len(a):
        return a, b
    nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while True:
        least = np.minimum(root[x], root[y])
        before = root.copy()
        np.minimum.at(root, root[x], least)
        np.minimum.at(root, root[y], least)
        while (root != root[root]).any():
            root = root[root]
        if (root == before).all():
            break
    moved = np.flatnonzero(root != np.arange(len(nodes)))
    return nodes[moved], nodes[root[moved]]


def _links(fp: np.ndarray, home: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links within runs of rows of one key."""
    bits, a, b = fp.view(np.uint64), [], []
    small = sizes <= 64
    first, length = starts[small], sizes[small]
    rows = np.repeat(first + length, length)
    at = np.repeat(first, length) + np.arange(length.sum()) - np.repeat(np.cumsum(length) - length, length) if len(length) else np.zeros(0, np.int64)
    for shift in range(1, int(length.max(initial=0))):
        inside = at + shift < rows
        at, rows = at[inside], rows[inside]
        i, j = at, at + shift
        near = (home[i] | home[j]) & (np.bitwise_count(bits[i] ^ bits[j]) <= DISTANCE) & (bits[i] != bits[j])
        a.append(fp[i[near]])
        b.append(fp[j[near]])
    for s, n in zip(starts[~small].tolist(), sizes[~small].tolist(), strict=True):
        held_a, held_b = [], []
        for k in range(s, s + n, 256):
            block = slice(k, min(s + n, k + 256))
            near = np.bitwise_count(bits[block, None] ^ bits[None, k : s + n]) <= DISTANCE
            near &= home[block, None] | home[None, k : s + n]
            i, j = np.nonzero(near)
            differ = bits[k + i] != bits[k + j]
            x, y = stars(fp[k + i[differ]], fp[k + j[differ]])
            held_a.append(x)
            held_b.append(y)
        x, y = stars(np.concatenate(held_a), np.concatenate(held_b))
        a.append(x)
        b.append(y)
    return stars(np.concatenate(a), np.concatenate(b)) if a else (fp[:0], fp[:0])


_FOUND = "a long, b long, key long, sub long, home boolean"


def _compare(rows: DataFrame, keys: list[str], split_at: int | None) -> DataFrame:
    """a, b: links; with split_at, rows of larger keys come back unchanged with their key and sub, and b null."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        passing: tuple | None = None  # the key of a run that is being handed back

        def out(a, b=None, key=None, sub=None, home=None) -> pa.RecordBatch:
            long = lambda x: pa.nulls(len(a), pa.int64()) if x is None else pa.array(x, pa.int64())
            return pa.RecordBatch.from_arrays([long(a), long(b), long(key), long(sub), pa.nulls(len(a), pa.bool_()) if home is None else pa.array(home, pa.bool_())], ["a", "b", "key", "sub", "home"])

        def handle(t: np.ndarray, last: bool) -> Iterator[pa.RecordBatch]:
            nonlocal held, passing
            cuts = np.flatnonzero((t[1:, : len(keys)] != t[:-1, : len(keys)]).any(axis=1)) + 1
            starts = np.append(0, cuts)
            sizes = np.diff(np.append(starts, len(t)))
            large = np.zeros(len(sizes), bool)
            if split_at is not None:
                large = sizes > split_at
                if passing is not None and tuple(t[0, : len(keys)]) == passing:
                    large[0] = True
            open_run = not last and not large[-1]
            for k in np.flatnonzero(large):
                r = t[starts[k] : starts[k] + sizes[k]]
                yield out(r[:, -2], None, r[:, 0], r[:, 1] if len(keys) > 1 else None, r[:, -1].astype(bool))
            passing = tuple(t[-1, : len(keys)]) if large[-1] else None
            held = [t[starts[-1] :]] if open_run else []
            done = ~large
            done[-1] &= not open_run
            done &= sizes > 1
            a, b = _links(np.ascontiguousarray(t[:, -2]), t[:, -1].astype(bool), starts[done], sizes[done])
            if len(a):
                yield out(a, b)

        for batch in batches:
            if batch.num_rows:
                now = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in [*keys, "fp", "home"]], axis=1)
                yield from handle(np.concatenate([*held, now]) if held else now, False)
        if held:
            yield from handle(held[0], True)

    dealt = rows.repartition(*[F.col(k) for k in keys]).sortWithinPartitions(*keys, F.col("home").desc())
    return dealt.select(*keys, "fp", "home").mapInArrow(run, _FOUND)


def links(distinct: DataFrame, store: Store) -> DataFrame:
    """a, b (a > b): links whose components are those of all pairs of the distinct fp at distance 3 or less."""

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = b.column("fp").to_numpy(zero_copy_only=False)
            for k in range(0, len(fp), 20_000):
                own = fp[k : k + 20_000]
                which, key, home = anchors(own.view(np.uint64))
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(own[which]), pa.array(home)], ["key", "fp", "home"])

    replicas = distinct.select("fp").mapInArrow(spread, "key long, fp long, home boolean")
    first = store.put("compared", _compare(replicas, ["key"], MOST))
    found = first.where("b is not null").select("a", "b")
    # an anchor's block holds 31 bits; of the other 33 bits' four parts, one is equal in linked fingerprints
    crowded = first.where("b is null")
    low = F.lit(_BLOCK).cast("long")
    other = F.when(F.col("key") < F.lit(1 << 31), F.shiftrightunsigned("a", 31)).otherwise(F.shiftrightunsigned("a", 62) * F.lit(1 << 31) + F.col("a").bitwiseAND(low))
    part = F.expr("inline(transform(array(0, 8, 16, 24), x -> named_struct('part', x, 'own', shiftrightunsigned(rest, x) & if(x = 24, 511, 255))))")
    parted = crowded.select("key", F.col("a").alias("fp"), "home", other.alias("rest")).select("key", "fp", "home", part)
    again = parted.select(F.col("key"), (F.col("part") * 512 + F.col("own")).cast("long").alias("sub"), "fp", "home")
    second = store.put("parted", _compare(again, ["key", "sub"], MOST))
    found = found.unionByName(second.where("b is not null").select("a", "b"))
    crowded = second.where("b is null").select("key", "sub", F.col("a").alias("fp"), "home")
    sizes = crowded.groupBy("key", "sub").agg(F.ceil(F.count("*") / MOST).cast("int").alias("blocks"))
    placed = crowded.join(sizes, ["key", "sub"]).withColumn("own", F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int"))
    meets = F.explode(F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda k: F.least(k, F.col("own")) * F.col("blocks").cast("long") + F.greatest(k, F.col("own"))))
    return found.unionByName(_compare(placed.select("key", "sub", meets.alias("pair"), "fp", "home"), ["key", "sub", "pair"], None).select("a", "b")).distinct()


def components(edges: DataFrame, store: Store) -> DataFrame:
    """node, root: every node of the links (a, b) and the least node of its component, by alternating star contractions.

    A star's centre may have any number of links: joins read both sides from stored tables, where Spark can split a
    large key among tasks; only the count of changes comes to the driver."""
    now, name = store.put("links0", edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct()), "links0"
    for k in itertools.count(1):  # a round either lowers a link's end or is the last
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = store.put(f"least{k}", both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m")))
        # large star: greater neighbours of a node link to the least of its neighbourhood
        wide = now.select(F.col("b").alias("u"), F.col("a").alias("v")).join(least.withColumnRenamed("a", "u"), "u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        wide = store.put(f"wide{k}", wide)
        # small star: a node and its smaller neighbours link to the least of them
        down = store.put(f"down{k}", wide.groupBy("a").agg(F.min("b").alias("m")))
        joined = wide.join(down, "a")
        narrow = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(down.select("a", F.col("m").alias("b"))).where("a <> b").distinct()
        narrow = store.put(f"links{k}", narrow)
        same = now.count() == narrow.count() and now.join(narrow, ["a", "b"], "left_anti").isEmpty()
        for old in (name, f"least{k}", f"wide{k}", f"down{k}"):
            store.drop(old)
        now, name = narrow, f"links{k}"
        if same:
            return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def _components_of(marks: DataFrame, store: Store) -> DataFrame:
    """fp, component_id of each distinct fingerprint. marks: doc_id, fp."""
    distinct = store.put("distinct", marks.groupBy("fp").agg(F.min("doc_id").alias("least")))
    roots = store.put("roots", components(links(distinct, store), store))
    placed = distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    placed = store.put("placed", placed)
    named = store.put("named", placed.groupBy("root").agg(F.min("least").alias("component_id")))
    return store.put("of", placed.join(named, "root").select("fp", "root", "component_id"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint (hex), component_id for every row."""
    texts = texts_of(docs, id_col, text_col)
    store = Store(texts.sparkSession, "simhash")
    marks = store.put("marks", fingerprints(texts))
    of = _components_of(marks, store)
    return marks.join(of, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keepers(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """row: the key of the row of each component that stays, that of the smallest id (a null one last), then key."""
    texts = texts_of(docs, id_col, text_col)
    store = Store(texts.sparkSession, "simhash")
    marks = store.put("marks", fingerprints(texts.withColumn("row", row_key(F.col("doc_id"), F.col("text")))))
    first = lambda: F.min(F.struct(F.col("doc_id").isNull().alias("u"), F.col("doc_id").alias("d"), F.col("row").alias("r")))
    best = marks.groupBy("fp").agg(first().alias("b")).join(_components_of(marks, store).select("fp", "root"), "fp")
    return best.groupBy("root").agg(F.min("b").alias("b")).select(F.col("b.r").alias("row"))
