"""The SimHash operator at a Jaccard threshold: wide positional fingerprints in the byte-position index.

A 64-bit majority fingerprint cannot find texts that share 0.8 of their shingles: its
bits then differ with probability acos(8/9) / pi = 0.15, so such pairs are spread over 2 to
some 18 differing bits, and 64 bits hold no key that most of them share.  Here position i
of a fingerprint of ``WIDTH`` bytes is the hash byte of the shingle that is smallest under
permutation i: two texts agree there with probability J + (1 - J) / 256, J being their
Jaccard similarity.  The index is the one of ``simhash``: fingerprints are posted under
conjunctions of positional bytes (``SLOTS`` keys of ``ROWS`` bytes), shared positional
bytes are tallied for every pair, pairs below ``MATCHES`` are dropped and the rest is
verified on its texts.  At J = 0.8 a pair shares a key with probability 0.999997, and
the number of shared bytes falls short of ``MATCHES`` with probability 1e-6.

Texts with equal sets of shingles are one node.  In posting lists of up to ``LONG``
nodes every pair is a candidate row.  Longer lists would make quadratically many rows: their
nodes are dealt into blocks of about ``TILE``, every two blocks of a list meet as a tile, and
a tile compares all its pairs on their shingles where it is and hands out only the links
that connect what it had not connected yet.  So every pair of every list is compared, and
links are exact; only the sharing of a key is by chance.

Defined cases: null and wordless texts are one node; texts of fewer words than a shingle
have one shingle, the whole sequence; a group keeps the row of its smallest id, of
several rows with that id and text one; a null id is the largest; columns other than doc_id
and text are only carried, whatever their names; a very long text must fit into a task; an
empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import simhash
from ._base import lookup, materialise, small_batches

SHINGLE = 5
LEAST = 0.8
SLOTS, ROWS = 32, 5
WIDTH = SLOTS * ROWS
#: Of 160 positions a pair of similarity 0.8 shares 128 on average, with a standard deviation of 5.
MATCHES = 104
LONG = 24
#: A block of a long list has about this many nodes, or so many bytes of shingles where these are more.
TILE, TILE_BYTES = 512, 4 << 20
#: Bytes of the table of shingles by nodes that a tile counts with at once.
PANEL = 32 << 20
#: Shingles whose minima are taken at once; bounds memory on very long texts.
BLOCK = 1 << 9

_draw = np.random.default_rng(20)
FACTORS = _draw.integers(0, 1 << 31, WIDTH, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
SHIFTS = _draw.integers(0, 1 << 32, WIDTH, dtype=np.uint32)


def shingles(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """The sorted distinct XXH64 values of all ``size``-word shingles (ASCII lower case)."""
    words = (text or "").encode("utf-8", "replace").translate(simhash.LOWER).split()
    if not words:
        return np.empty(0, np.uint64)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: max(1, len(words) - size + 1)].tolist()
    ends = ends[min(size, len(words)) - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    return np.unique(np.array([digest(joined[a:b], simhash.SEED) for a, b in zip(starts, ends)], np.uint64))


def fingerprint(grams: np.ndarray) -> bytes:
    """The hash byte of the smallest shingle under each permutation; no bytes for no shingles."""
    if not len(grams):
        return b""
    low = np.full(WIDTH, ~np.uint32(0))
    some = (grams >> np.uint64(32)).astype(np.uint32)
    for k in range(0, len(some), BLOCK):
        low = np.minimum(low, (some[k : k + BLOCK, None] * FACTORS + SHIFTS).min(axis=0))
    # A permuted value names its shingle; its bits are mixed once more for the byte.
    low = (low ^ (low >> np.uint32(15))) * np.uint32(0x2C1B3C6D)
    return ((low ^ (low >> np.uint32(12))) * np.uint32(0x297A2D39) >> np.uint32(24)).astype(np.uint8).tobytes()


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both) if len(a) + len(b) else 1.0


def forest(grams: list[np.ndarray], least: float) -> tuple[np.ndarray, np.ndarray]:
    """Links (positions a < b) of similarity ``least`` or more that connect what all such links connect, every pair being compared."""
    size, owner = np.array([len(g) for g in grams]), np.repeat(np.arange(len(grams)), [len(g) for g in grams])
    _, ids, held = np.unique(np.concatenate(grams), return_inverse=True, return_counts=True)
    common = held[ids] > 1  # a shingle of one text alone is shared by no pair
    number = np.cumsum(held > 1) - 1
    ids, owner, kinds = number[ids[common]], owner[common], int((held > 1).sum())
    ends = np.concatenate(([0], np.cumsum(np.bincount(owner, minlength=len(grams)))))
    group, found = np.arange(len(grams)), []
    wide = max(1, PANEL // max(1, kinds))
    for lo in range(0, len(grams), wide):
        hi = min(len(grams), lo + wide)
        has = np.zeros((kinds, hi - lo), np.uint8)
        has[ids[ends[lo] : ends[hi]], owner[ends[lo] : ends[hi]] - lo] = 1
        for i in range(hi - 1):
            start = max(lo, i + 1)
            both = has[ids[ends[i] : ends[i + 1]], start - lo :].sum(axis=0, dtype=np.int32)
            near = np.flatnonzero((both / (size[i] + size[start:hi] - both) >= least) & (group[start:hi] != group[i])) + start
            if len(near):
                others, first = np.unique(group[near], return_index=True)
                found += [(i, j) for j in near[first].tolist()]
                group[np.isin(group, others)] = group[i]
    both = np.array(found, np.int64).reshape(-1, 2)
    return both[:, 0], both[:, 1]


def _tiles(least: float):
    def run(tile: pa.Table) -> pa.Table:
        nodes = tile.column("node").to_numpy()
        i, j = forest([np.frombuffer(g, np.uint64) for g in tile.column("grams").to_pylist()], least)
        return pa.table({"a": np.minimum(nodes[i], nodes[j]), "b": np.maximum(nodes[i], nodes[j])})

    return run


def _gathered(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            grams = pa.array([shingles(t.as_py(), size).tobytes() for t in batch.column("text")], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("node"), grams], ["node", "grams"])

    return run


def _sketches(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nodes, prints, n_grams = [], [], []
            for t in batch.column("text"):
                grams = shingles(t.as_py(), size)
                nodes.append(xxhash.xxh64_intdigest(grams.tobytes()) - (1 << 63))
                prints.append(fingerprint(grams))
                n_grams.append(len(grams))
            columns = [batch.column("doc_id"), batch.column("row_key"), pa.array(nodes, pa.int64()), pa.array(prints, pa.binary()), pa.array(n_grams, pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "row_key", "node", "print", "n_grams"])

    return run


def _tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs that share at least ``MATCHES`` positional bytes."""
    for batch in batches:
        a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, WIDTH) for c in ("print_a", "print_b"))
        yield batch.select(["a", "b"]).filter(pa.array((a == b).sum(axis=1) >= MATCHES))


def _verified(size: int, least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = lru_cache(64)(lambda t: shingles(t, size))  # a node's text comes with each of its pairs
        for batch in batches:
            near = [jaccard(held(x.as_py()), held(y.as_py())) >= least for x, y in zip(batch.column("text_a"), batch.column("text_b"))]
            yield batch.select(["a", "b"]).filter(pa.array(near, pa.bool_()))

    return run


def postings(nodes: DataFrame, long_list: int = LONG, tile: int = TILE) -> tuple[DataFrame, DataFrame]:
    """(key, node, n, blocks) for keys of several nodes: the rows of short lists and of long ones."""
    keys = [F.xxhash64(F.lit(s), F.substring("print", s * ROWS + 1, ROWS)) for s in range(SLOTS)]
    posted = nodes.where(F.octet_length("print") > 0).select("node", F.explode(F.array(*keys)).alias("key"), "n_grams")
    lists = posted.groupBy("key").agg(F.count("*").alias("n_rows"), F.sum("n_grams").alias("n_grams")).where("n_rows > 1")
    blocks = F.ceil(F.greatest(F.col("n_rows") / tile, F.col("n_grams") * 8 / TILE_BYTES))
    lists = materialise(lists.select("key", "n_rows", F.col("n_rows").alias("n"), blocks.cast("int").alias("blocks")), "wide-lists")
    placed = materialise(lookup(posted.drop("n_grams"), lists, ["key"], F.col("node")).where("n is not null"), "wide-placed")
    return placed.where(F.col("n") <= long_list), placed.where(F.col("n") > long_list)


def _texts(ends: DataFrame, nodes: DataFrame, keyed: DataFrame) -> DataFrame:
    """(node, text) of distinct nodes."""
    wanted = nodes.join(ends, "node").select("node", "row_key")
    return keyed.join(wanted, "row_key").dropDuplicates(["row_key", "node"]).select("node", "text")


def linked_tiles(long: DataFrame, nodes: DataFrame, keyed: DataFrame, size: int, least: float) -> DataFrame:
    """Links (a, b) that connect what the similar pairs of the long lists connect: all pairs are compared, within tiles of two blocks."""
    texts = _texts(long.select("node").distinct(), nodes, keyed)
    grams = materialise(texts.mapInArrow(_gathered(size), "node long, grams binary"), "wide-grams", "zstd")
    last = F.col("blocks") - 1
    block = F.pmod(F.xxhash64("node", "key"), F.col("blocks")).cast("int")
    others = F.when(F.col("blocks") == 1, F.array(F.lit(0))).otherwise(F.filter(F.sequence(F.lit(0), last), lambda c: c != F.col("block")))
    dealt = long.withColumn("block", block).select("key", "node", "block", F.explode(others).alias("other"))
    tiles = dealt.select("key", "node", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"))
    # A node is in one list a slot at most, so no node owns many rows here.
    met = tiles.join(grams, "node").groupBy("key", "low", "high").applyInArrow(_tiles(least), "a long, b long")
    return materialise(met, "wide-tiles")


def _with_ends(pairs: DataFrame, nodes: DataFrame, value: str) -> DataFrame:
    """Adds a value of both ends of each pair (materialised); those of ends with very many pairs are broadcast."""
    out = pairs
    for side in "ab":
        degree = pairs.groupBy(side).agg(F.count("*").alias("n_rows"))
        facts = nodes.select(F.col("node").alias(side), F.col(value).alias(f"{value}_{side}")).join(degree, side)
        out = lookup(out, materialise(facts, f"wide-{value}-{side}", "zstd"), [side], F.xxhash64("a", "b"))
    return out


def verified(pairs: DataFrame, nodes: DataFrame, keyed: DataFrame, size: int, least: float) -> DataFrame:
    """The pairs (a, b) that pass the tally of positional bytes and whose texts reach the similarity."""
    found = materialise(pairs.distinct(), "wide-pairs")
    likely = _with_ends(found, nodes, "print").mapInArrow(_tally, "a long, b long")
    likely = materialise(likely, "wide-likely")
    ends = likely.select(F.col("a").alias("node")).union(likely.select("b")).distinct()
    texts = materialise(_texts(ends, nodes, keyed), "wide-texts", "zstd")
    return materialise(_with_ends(likely, texts, "text").mapInArrow(_verified(size, least), "a long, b long"), "wide-edges")


def grouped(docs: DataFrame, size: int = SHINGLE, least: float = LEAST, long_list: int = LONG, tile: int = TILE) -> DataFrame:
    """doc_id, row_key and root (smallest node of the group) of every document."""
    small_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    keyed = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("row_key"))
    sketches = materialise(keyed.mapInArrow(_sketches(size), f"doc_id {kind}, row_key long, node long, print binary, n_grams long"), "wide-prints")
    nodes = materialise(sketches.groupBy("node").agg(F.min_by("print", "row_key").alias("print"), F.min("row_key").alias("row_key"), F.min("n_grams").alias("n_grams"), F.count("*").alias("n_rows")), "wide-nodes")
    short, long = postings(nodes, long_list, tile)
    lists = short.groupBy("key").agg(F.sort_array(F.collect_list("node")).alias("all"))
    pairs = lists.select(F.posexplode("all").alias("i", "a"), "all").select("a", F.explode(F.slice("all", F.col("i") + 2, F.size("all"))).alias("b"))
    edges = verified(pairs, nodes, keyed, size, least)
    if not long.isEmpty():
        edges = edges.union(linked_tiles(long, nodes, keyed, size, least))
    roots = simhash.components(edges)
    facts = nodes.select("node", "n_rows").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    return lookup(sketches.drop("print", "n_grams"), materialise(facts, "wide-facts"), ["node"], F.col("row_key")).select("doc_id", "row_key", "root")


def dedup(docs: DataFrame, size: int = SHINGLE, least: float = LEAST) -> DataFrame:
    """One row of ``docs`` for each group of near copies."""
    return simhash.one_of_each(docs, grouped(docs, size, least))
