"""SimHash fingerprints and near-duplicate groups through a byte-position inverted index.

Two 64-bit fingerprints that differ in at most ``radius`` = 2 bits agree in at least
8 - 2 = 6 of their 8 positional bytes.  The index posts every *distinct* fingerprint
under conjunctions of positional bytes (four byte pairs, taken two at a time: six
32-bit keys, one of which any such pair must share, since two differing bits spoil at
most two of the four pairs).  Within a posting list pairs are tallied: shared
positional bytes are counted, pairs below the guaranteed six are dropped, the rest is
verified by counting differing bits.

A posting list longer than ``LONG`` would make quadratically many pairs.  Its
fingerprints are linked exactly by another route: two fingerprints are within two bits
iff they have a common neighbour within one bit, so each posts its 65 neighbours and is
linked to the smallest fingerprint at each of them, which is linear in their number.

Components are found over distinct fingerprints by alternating star contractions, in
rounds written to the shared folder; nothing is collected.

Texts that share 0.8 of their 5-word shingles, rather than close fingerprints, are the
subject of ``widehash``, which uses the same kind of index.

Defined cases: null and wordless texts have fingerprint zero and link like any other;
texts of one or two words have one shingle, the whole sequence; a very long text must fit
into a task; exact copies and repeated rows share a fingerprint; a component whose documents
all have null ids has a null component id; ties for a kept row go to the smallest id, then
to any one of its equal texts; columns other than doc_id and text are only carried, whatever
their names; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ._base import aliased, lookup, materialise, small_batches, table

SHINGLE = 3
SEED = 42
RADIUS = 2
#: Posting lists up to this length are tallied pair by pair.
LONG = 24
#: Shingles hashed before their bits are added up; bounds memory on very long texts.
BLOCK = 1 << 14


def fingerprint(text: str | None, size: int = SHINGLE, seed: int = SEED) -> int:
    """Majority bit of the XXH64 values of all ``size``-word shingles (ASCII lower case), as a signed 64-bit integer."""
    words = (text or "").encode("utf-8", "replace").translate(LOWER).split()
    if not words:
        return 0
    joined = b" ".join(words)
    n = max(1, len(words) - size + 1)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[:n].tolist()
    ends = ends[min(size, len(words)) - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    ones = np.zeros(64, np.int64)
    for k in range(0, n, BLOCK):
        h = np.array([digest(joined[a:b], seed) for a, b in zip(starts[k : k + BLOCK], ends[k : k + BLOCK])], dtype=">u8")
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > n).tobytes(), "big", signed=True)


#: Lower-cases the 26 ASCII capitals only.
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def _hash_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        prints = [fingerprint(t.as_py()) for t in batch.column("text")]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("row_key"), pa.array(prints, pa.int64())], ["doc_id", "row_key", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, row_key (a hash of id and text) and fp (the fingerprint as a signed long) of every document."""
    small_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("row_key")).mapInArrow(_hash_batches, f"doc_id {kind}, row_key long, fp long")


def shared_bytes(a: Column, b: Column) -> Column:
    """How many of the eight positional bytes two fingerprints share."""
    differ = a.bitwiseXOR(b)
    hit = [F.when(F.shiftrightunsigned(differ, 8 * i).bitwiseAND(F.lit(255)) == 0, 1).otherwise(0) for i in range(8)]
    total = hit[0]
    for h in hit[1:]:
        total = total + h
    return total


def _postings(nodes: DataFrame) -> DataFrame:
    """(slot, key, fp): each fingerprint under every conjunction of two of its four byte pairs."""
    part = [F.shiftrightunsigned("fp", 16 * i).bitwiseAND(F.lit(65535)) for i in range(4)]
    slots = [F.struct(F.lit(n).alias("slot"), F.shiftleft(part[i], 16).bitwiseOR(part[j]).alias("key")) for n, (i, j) in enumerate(combinations(range(4), 2))]
    return nodes.select("fp", F.explode(F.array(*slots)).alias("p")).select("p.slot", "p.key", "fp")


def links(nodes: DataFrame, radius: int = RADIUS, long_list: int = LONG) -> DataFrame:
    """Edges (a, b) between distinct fingerprints whose connected components are those of "differ in <= radius bits".

    From short posting lists come all verified pairs; from long ones the star links of common neighbours.
    """
    if radius != 2:
        raise ValueError("the index is laid out for a radius of two bits")
    posted = _postings(nodes)
    # Counting first keeps long lists out of the gathering below: a list is gathered only when it is short.
    lists = materialise(posted.groupBy("slot", "key").agg(F.count("*").alias("n_rows")).where("n_rows > 1").withColumn("n", F.col("n_rows")), "simhash-lists")
    placed = materialise(lookup(posted, lists, ["slot", "key"], F.col("fp")).where("n is not null"), "simhash-postings")
    short = placed.where(F.col("n") <= long_list).groupBy("slot", "key").agg(F.sort_array(F.collect_list("fp")).alias("fps"))
    pairs = (
        short.select(F.posexplode("fps").alias("i", "a"), "fps")
        .select("a", F.explode(F.slice("fps", F.col("i") + 2, F.size("fps"))).alias("b"))
        .where(shared_bytes(F.col("a"), F.col("b")) >= 8 - radius)
        .where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius)
    )
    hot = placed.where(F.col("n") > long_list).select("fp").distinct()
    flips = F.array(F.lit(0).cast("long"), *[F.lit(1 << i if i < 63 else -(1 << 63)).cast("long") for i in range(64)])
    balls = hot.select("fp", F.explode(F.transform(flips, lambda m: F.col("fp").bitwiseXOR(m))).alias("at"))
    stars = balls.join(balls.groupBy("at").agg(F.min("fp").alias("hub"), F.count("*").alias("n")).where("n > 1"), "at")
    return pairs.union(stars.where("fp <> hub").select(F.col("hub").alias("a"), F.col("fp").alias("b"))).distinct()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root): root is the smallest node of the component, for every node that has an edge.

    Alternates large-star and small-star contractions until the edges are stars; each round is durable.
    A hub's smallest neighbour is found by partial sums and brought to its edges by ``lookup``, so that a hub's edges need not meet in one task.
    """
    edges = materialise(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "cc-0")
    before = None
    for k in range(max_rounds):
        # Large star: a node's larger neighbours are hung on its smallest one.
        both = edges.union(edges.select("v", "u")).toDF("u", "v")
        low = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n_rows")).withColumn("m", F.least("u", "m"))
        large = lookup(both, materialise(low, f"cc-{k}-low"), ["u"], F.col("v")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large = materialise(large, f"cc-{k}-large")
        # Small star: a node and its smaller neighbours are hung on the smallest of them.
        low = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n_rows"))
        small = lookup(large, materialise(low, f"cc-{k}-low2"), ["u"], F.col("v"))
        small = small.select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).distinct()
        edges = materialise(small, f"cc-{k + 1}")
        state = edges.agg(F.count("*"), F.sum(F.hash("u", "v").cast("long")), F.sum(F.xxhash64("u", "v").bitwiseAND(F.lit((1 << 40) - 1)))).first()
        if state == before:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).union(edges.select(F.col("v"), F.col("v")).distinct())
        before = state
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def grouped(docs: DataFrame) -> DataFrame:
    """doc_id, row_key, fp, root (smallest fingerprint of the group) and component_id (its smallest doc_id) of every document."""
    prints = materialise(fingerprints(docs), "simhash-fp")
    nodes = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("n_rows")), "simhash-nodes")
    found = components(links(nodes.select("fp")))
    rooted = materialise(nodes.join(found.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp")), "simhash-rooted")
    least = materialise(rooted.groupBy("root").agg(F.min("first_id").alias("component_id"), F.count("*").alias("n_rows")), "simhash-least")
    facts = materialise(lookup(rooted, least, ["root"], F.col("fp")).select("fp", "n_rows", "root", "component_id"), "simhash-facts")
    return lookup(prints, facts, ["fp"], F.col("row_key"))


def dedup(docs: DataFrame) -> DataFrame:
    """One row of ``docs`` for each group of close fingerprints."""
    return one_of_each(docs, grouped(docs))


def one_of_each(docs: DataFrame, groups: DataFrame) -> DataFrame:
    """One row of ``docs`` for each root of ``groups``: that with the smallest doc_id; of several with that id, one."""
    order = F.struct(F.col("doc_id").isNull(), "doc_id", "row_key")
    best = groups.groupBy("root").agg(F.min(order).alias("best")).select("best.doc_id", "best.row_key")
    keep = best.select(F.coalesce("doc_id", F.lit(-1)).alias("id"), F.col("row_key").alias("key"))
    held, back = aliased(docs, id=F.coalesce("doc_id", F.lit(-1)), key=F.xxhash64("doc_id", "text"))
    # Repeated rows are dropped by partial aggregation, before they meet in a task.
    return held.join(keep, ["id", "key"], "left_semi").dropDuplicates(["id", "key"]).select(back)


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = grouped(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
