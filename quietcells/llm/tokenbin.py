"""Token ids in length-delimited binary records with a separate offset index.

A shard is a run of records: length (u64), masked CRC-32C of the length, data, masked
CRC-32C of the data; the framing of TFRecord files, so their readers can walk a shard.
``data`` holds the document id and its token ids (u16 where the vocabulary allows it,
else u32).  The index is a Parquet table (shard, doc_id, offset, length, start,
n_tokens); any record can be fetched alone, in any order.

Documents go to shards by ranges of ``doc_id`` and are sorted inside, so the shards in
order hold ascending ids.  Token ids are compressed while they are shuffled.

Texts are encoded by the tokenizers library.  For vocabularies whose pre-tokenizer
drops white space (``by_word``) the library encodes each distinct word once and the ids
of a text are put together from its words, by Arrow and numpy; other vocabularies, and
texts that may hold the string of a special token, get whole texts.

Defined cases: a null text is an empty one and has the end id alone; null ids come
first; rows that repeat an id are ordered by their ids' checksum, and an id with many rows
is dealt over several shards by it (rows that agree in both are ties, in any order); a very
long text is one record, so it must fit into a task; columns other than doc_id and text
are not read, whatever their names; an empty table writes no shard.
"""

from __future__ import annotations

import os
import struct
import zlib
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._base import materialise, small_batches, table, work_path, worker_state
from ._files import Commit, opened, qualified

END_ID = 2
ROWS_PER_SHARD = 100_000
#: Bytes of words and their ids that a worker remembers, twice; WORD_BYTES is what Python adds to each.
CACHED_BYTES = 64 << 20
WORD_BYTES = 180
CACHED_LENGTH = 64
READ_BYTES = 4 << 20
#: Bytes of ids that are framed at once.
FRAMED_BYTES = 4 << 20

# Fixed values of CRC-32C and of the masking of record checksums.
CRC32C_POLYNOMIAL = 0x82F63B78
MASK_DELTA = 0xA282EAD8


class Crc32c:
    """CRC-32C of many byte strings at once: words are folded pairwise with zero-append operators."""

    def __init__(self) -> None:
        step = np.arange(256, dtype=np.uint32)
        for _ in range(8):
            step = np.where(step & 1, (step >> 1) ^ np.uint32(CRC32C_POLYNOMIAL), step >> 1)
        bit = (np.uint32(1) << np.arange(32, dtype=np.uint32)).astype(np.uint32)
        self.images = [step[bit & 0xFF] ^ (bit >> 8)]
        self.tables: list[tuple[np.ndarray, np.ndarray]] = []

    def shift(self, crc: np.ndarray, level: int) -> np.ndarray:
        """The registers after 2**level zero bytes."""
        while len(self.tables) <= level:
            image = self.images[-1]
            pair = []
            for half in (image[:16], image[16:]):
                t = np.zeros(65536, np.uint32)
                for b in range(16):
                    t[1 << b : 2 << b] = t[: 1 << b] ^ half[b]
                pair.append(t)
            self.tables.append(tuple(pair))
            self.images.append(pair[0][image & 0xFFFF] ^ pair[1][image >> 16])
        low, high = self.tables[level]
        return low[crc & 0xFFFF] ^ high[crc >> 16]

    def __call__(self, blobs: list[bytes]) -> np.ndarray:
        sizes = np.fromiter(map(len, blobs), np.int64, len(blobs))
        # Leading zero bytes leave a register of zero unchanged, so records are aligned at their ends.
        padded = b"".join(b"\0" * (-len(b) % 4) + b for b in blobs)
        crc = self.shift(np.frombuffer(padded, "<u4"), 2)
        n = (sizes + 3) // 4
        level = 2
        while len(n) and n.max() > 1:
            odd = n % 2
            if odd.any():
                first = np.concatenate(([0], np.cumsum(n)[:-1]))
                crc = np.insert(crc, first[odd == 1], np.uint32(0))
                n = n + odd
            crc = self.shift(crc[0::2], level) ^ crc[1::2]
            n = n // 2
            level += 1
        raw = np.zeros(len(blobs), np.uint32)
        raw[n > 0] = crc
        start = np.full(len(blobs), 0xFFFFFFFF, np.uint32)
        for bit in range(int(sizes.max()).bit_length() if len(sizes) else 0):
            start = np.where(sizes >> bit & 1, self.shift(start, bit), start)
        return raw ^ start ^ np.uint32(0xFFFFFFFF)

    def masked(self, blobs: list[bytes]) -> np.ndarray:
        c = self(blobs)
        return ((c >> np.uint32(15)) | (c << np.uint32(17))) + np.uint32(MASK_DELTA)


def _byte_signs() -> dict[int, str]:
    """The visible sign that byte-level vocabularies use for each byte: itself where it is visible, else the next free one from 256 on."""
    visible = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    free = iter(range(256, 512))
    signs = {b: chr(b) if b in visible else chr(next(free)) for b in range(256)}
    signs[0x20] = " "  # here it parts words
    return signs


BYTE_SIGNS = _byte_signs()
#: Small Latin letters, the common accented ones included; and the ASCII signs, of which the library's splitter makes a part of their own after letters.
LETTERS = "a-z\u00df-\u00f6\u00f8-\u00ff"
SIGNS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"


class Encoder:
    """Texts to ids with the tokenizers library; with ``by_word`` each new word of a worker is encoded once."""

    def __init__(self, path: str, by_word: bool) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # the task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.dtype = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
        # Words of the last CACHED_BYTES or more; the older half goes when the newer one is full.
        self.by_word, self.cache, self.older, self.held = by_word, {}, {}, 0
        self.special = [t.content.lower() for t in self.tokenizer.get_added_tokens_decoder().values()]
        # A sign of one id that stands between words which do not hold it; such an id comes from that sign only.
        single = ((c, self._ids(c)) for c in "|~^")
        self.sign, self.sign_id = next(((c, i[0]) for c, i in single if len(i) == 1), (None, None))

    def _ids(self, text: str) -> list[int]:
        return self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids

    def _words(self, words: list[str]) -> list[bytes]:
        """Ids of each word, from library calls over many words at once."""
        if self.sign is None:
            return [np.array(self._ids(w), self.dtype).tobytes() for w in words]
        found: list[bytes] = []
        between = f" {self.sign} "
        plain = ["" if self.sign in w else w for w in words]
        for at in range(0, len(words), 200):
            ids = np.array(self._ids(between.join(plain[at : at + 200])), self.dtype)
            held, item, start = ids.tobytes(), ids.itemsize, 0
            for cut in [*(np.flatnonzero(ids == self.sign_id) * item).tolist(), len(held)]:
                found.append(held[start:cut])
                start = cut + item
        for n, w in enumerate(words):
            if self.sign in w:
                found[n] = np.array(self._ids(w), self.dtype).tobytes()
        return found

    @cached_property
    def bare(self):
        """The vocabulary's merges without normalising and splitting, and which ids end a word; None where probes show that plain words need more."""
        from tokenizers import Tokenizer, pre_tokenizers

        if not isinstance(self.tokenizer.pre_tokenizer, pre_tokenizers.Sequence) or not self.tokenizer.model.end_of_word_suffix:
            return None
        bare = Tokenizer(self.tokenizer.model)
        bare.pre_tokenizer = pre_tokenizers.CharDelimiterSplit(" ")
        suffix = self.tokenizer.model.end_of_word_suffix
        self.ends = np.array([(self.tokenizer.id_to_token(i) or "").endswith(suffix) for i in range(self.tokenizer.get_vocab_size())])
        probes = ["the", "zyxwvut", "straße", "éàüñ", "a", "ÿøöß", "internationalization"]
        whole = [np.array(self._ids(w), self.dtype).tobytes() for w in probes]
        apart = all(self._ids(f"abc{c}! é{c}") == self._ids(f"abc {c}! é {c}") for c in SIGNS)
        return bare if apart and self._bare_words(bare, probes) == whole else None

    def _bare_words(self, bare, words: list[str]) -> list[bytes]:
        """Ids of words of small Latin letters: such words are one piece for the library's splitter and unchanged by its normaliser."""
        found: list[bytes] = []
        for at in range(0, len(words), 500):
            text = " ".join(words[at : at + 500]).encode().decode("latin-1").translate(BYTE_SIGNS)
            ids = np.array(bare.encode_batch_fast([text], add_special_tokens=False)[0].ids, self.dtype)
            held, start = ids.tobytes(), 0
            for cut in ((np.flatnonzero(self.ends[ids]) + 1) * ids.itemsize).tolist():
                found.append(held[start:cut])
                start = cut
        if len(found) != len(words):
            raise ValueError("the ends of words do not match")
        return found

    def _known(self, words: list[str]) -> list[bytes | None]:
        """Ids of the words that are remembered."""
        found = list(map(self.cache.get, words))
        if self.older:
            lost = [k for k, v in enumerate(found) if v is None]
            again = [(k, v) for k, v in zip(lost, map(self.older.get, [words[k] for k in lost])) if v is not None]
            for k, v in again:
                found[k] = v
            self._remember([words[k] for k, _ in again], [v for _, v in again])
        return found

    def _remember(self, words: list[str], ids: list[bytes]) -> None:
        if self.held > CACHED_BYTES:
            self.cache, self.older, self.held = {}, self.cache, 0
        self.cache.update(zip(words, ids))
        self.held += len("".join(words)) + len(b"".join(ids)) + WORD_BYTES * len(words)

    def _learned(self, fresh: list[str]) -> list[bytes]:
        """Ids of words that are not remembered."""
        plain = np.zeros(len(fresh), bool)
        if self.bare:
            plain = pc.match_substring_regex(pa.array(fresh, pa.string()), f"^[{LETTERS}]+$").to_numpy(zero_copy_only=False)
        found: list[bytes] = [b""] * len(fresh)
        for at, encode in ((np.flatnonzero(plain), lambda some: self._bare_words(self.bare, some)), (np.flatnonzero(~plain), self._words)):
            some = [fresh[k] for k in at.tolist()]
            for k, ids in zip(at.tolist(), encode(some) if some else ()):
                found[k] = ids
        short = [k for k, w in enumerate(fresh) if len(w) <= CACHED_LENGTH]
        self._remember([fresh[k] for k in short], [found[k] for k in short])
        return found

    def _parts(self, words: pa.Array) -> tuple[pa.Array, np.ndarray]:
        """Distinct parts, and the two of each word: plain letters and the signs after them, or the whole word and nothing."""
        if not self.bare:
            none = pa.array([""] * len(words), words.type)
            parts = pa.concat_arrays([words, none]).dictionary_encode()
        else:
            stem = pc.ascii_rtrim(words, characters=SIGNS)
            plain = pc.match_substring_regex(stem, f"^[{LETTERS}]+$")
            tail = pc.replace_substring_regex(words, f"^[{LETTERS}]+", "")
            parts = pa.concat_arrays([pc.if_else(plain, stem, words), pc.if_else(plain, tail, "")]).dictionary_encode()
        return parts.dictionary, parts.indices.to_numpy(zero_copy_only=False).reshape(2, len(words))

    def _whole(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, self.dtype).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def __call__(self, texts: pa.Array) -> list[bytes]:
        """Per text (null: empty), its ids as little-endian integers of ``dtype``."""
        texts = pc.fill_null(texts, "")
        if not self.by_word:
            return self._whole(texts.to_pylist())
        odd = np.zeros(len(texts), bool)
        for token in self.special:
            odd |= pc.match_substring(texts, token, ignore_case=True).to_numpy(zero_copy_only=False)
        # Only ASCII white space cuts here, which every part of the library treats as such.
        lists = pc.ascii_split_whitespace(pc.ascii_lower(texts) if self.lowers else texts)
        words = lists.flatten().dictionary_encode()
        distinct, pair = self._parts(words.dictionary)
        each = distinct.to_numpy(zero_copy_only=False).tolist()
        held = self._known(each)
        fresh = [k for k, i in enumerate(held) if i is None]
        for k, i in zip(fresh, self._learned([each[k] for k in fresh]) if fresh else ()):
            held[k] = i
        # Ids of the distinct parts, of the distinct words, of all words.
        item = self.dtype.itemsize
        size = np.fromiter(map(len, held), np.int32, len(held)) // np.int32(item)
        pool, ends = gathered(np.frombuffer(b"".join(held), self.dtype), size, pair.T.ravel())
        pool, ends = gathered(pool, np.diff(ends[::2]), words.indices.to_numpy(zero_copy_only=False))
        flat, ends = pool.tobytes(), ends.astype(np.int64)[lists.offsets.to_numpy() - lists.offsets[0].as_py()] * item
        found = [flat[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())]
        for k in np.flatnonzero(odd).tolist():
            found[k] = self._whole([texts[k].as_py()])[0]
        return found

    @cached_property
    def lowers(self) -> bool:
        """Does the vocabulary ignore the case of ASCII letters?"""
        return self._ids("AZ Az") == self._ids("az az")


def gathered(pool: np.ndarray, size: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The stretches ``at`` of a pool that is cut into stretches of ``size``, one after the other, and where each starts and ends.

    A text has less than 2**31 bytes, so its ids can be counted in 32 bits.
    """
    first = np.cumsum(size, dtype=np.int32) - size
    n = size[at]
    ends = np.concatenate((np.zeros(1, np.int32), np.cumsum(n, dtype=np.int32)))
    step = np.repeat(first[at] - ends[:-1], n)
    step += np.arange(len(step), dtype=np.int32)
    return pool[step], ends


def held_encoder(path: str, by_word: bool) -> Encoder:
    """The worker process' encoder for a vocabulary."""
    state, key = worker_state(), ("tokenizer", path, by_word)
    if key not in state:
        state[key] = Encoder(path, by_word)
    return state[key]


def blocks(texts: pa.Array, size: int = 4 << 20) -> Iterator[pa.Array]:
    """The texts of an Arrow column in runs of about ``size`` bytes."""
    lengths = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)
    run = np.cumsum(lengths) // size
    cuts = [0, *(np.flatnonzero(np.diff(run)) + 1).tolist(), len(texts)]
    for a, b in zip(cuts, cuts[1:]):
        yield texts.slice(a, b - a)


def frame(datas: list[bytes], crc: Crc32c) -> list[bytes]:
    heads = [struct.pack("<Q", len(d)) for d in datas]
    return [h + struct.pack("<I", a) + d + struct.pack("<I", b) for h, a, d, b in zip(heads, crc.masked(heads).tolist(), datas, crc.masked(datas).tolist())]


def unframe(records: list[bytes], crc: Crc32c) -> list[bytes]:
    """The data of whole records; wrong lengths or checksums raise."""
    heads, datas = [r[:8] for r in records], [r[12:-4] for r in records]
    for r, d in zip(records, datas):
        if struct.unpack_from("<Q", r)[0] != len(d):
            raise ValueError("a record's length does not match the index")
    for given, at in ((heads, 8), (datas, -4)):
        told = [struct.unpack_from("<I", r, at if at > 0 else len(r) - 4)[0] for r in records]
        if told != crc.masked(given).tolist():
            raise ValueError("a record's checksum is wrong")
    return datas


def pack(doc_id: int | None, ids: bytes, width: int) -> bytes:
    return struct.pack("<BBxxxxxxq", width, doc_id is None, doc_id or 0) + ids


def unpack(data: bytes) -> tuple[int | None, np.ndarray]:
    width, null, doc_id = struct.unpack_from("<BBxxxxxxq", data)
    return (None if null else doc_id), np.frombuffer(data, f"<u{width}", offset=16)


def _uncompressed(rows: Iterator[tuple[int | None, bytes]]) -> Iterator[list[tuple[int | None, int, bytes]]]:
    """(doc_id, width, ids) of compressed rows, in runs of about FRAMED_BYTES: copies compress very well, so a small batch may hold a lot."""
    unzip, run, held = zstandard.ZstdDecompressor(), [], 0
    for doc_id, h in rows:
        run.append((doc_id, h[0], unzip.decompress(h[1:])))
        held += len(run[-1][2])
        if held >= FRAMED_BYTES:
            yield run
            run, held = [], 0
    if run:
        yield run


def placed(docs: DataFrame, shards: int) -> tuple[np.ndarray, np.ndarray, int]:
    """How rows are dealt over shards: the distinct upper bounds of doc_id, the first shard of each range, and the shards of null ids.

    An id that fills several quantiles is a range of its own, dealt over as many shards by the rows' checksums.
    """
    at = [k / shards for k in range(1, shards)]
    found = docs.agg(F.percentile_approx("doc_id", at or [0.5], 10 * shards).alias("b"), F.count("*").alias("n"), F.count("doc_id").alias("ids")).first()
    bounds = np.array(found["b"] or [], np.int64)
    none = -(-shards * (found["n"] - found["ids"]) // max(1, found["n"]))
    values, times = np.unique(bounds, return_counts=True)
    # A bound that comes once ends a range; one that comes often is preceded by the range of the ids below it.
    ends = [(int(v) - (step == 0 and t > 1), int(t) if step else 1) for v, t in zip(values, times) for step in ((0, 1) if t > 1 else (0,))]
    width = np.array([w for _, w in ends] + [1], np.int64)
    return np.array([e for e, _ in ends], np.int64), np.concatenate(([0], np.cumsum(width))), int(none)


def write(docs: DataFrame, tokenizer: str, by_word: bool = True, end_id: int = END_ID) -> tuple[str, DataFrame]:
    """Writes shards of ``docs`` (doc_id, text); the folder's URI and the index."""
    spark = docs.sparkSession
    small_batches(spark)
    n = docs.count()
    shards = max(int(spark.conf.get("spark.sql.shuffle.partitions")), n // ROWS_PER_SHARD + 1)
    bounds, first, none = placed(docs, shards)
    shards = none + int(first[-1])
    root = qualified(spark, work_path(spark, "tokens"))

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, zip_ = held_encoder(tokenizer, by_word), zstandard.ZstdCompressor(level=1)
        end, mark = np.array([end_id], encoder.dtype).tobytes(), bytes([encoder.dtype.itemsize])
        for b in batches:
            at = 0
            for block in blocks(b.column("text")):
                ids = [i + end for i in encoder(block)]
                doc = b.column("doc_id").slice(at, len(block)).cast(pa.int64())
                at += len(block)
                crc = np.fromiter(map(zlib.crc32, ids), np.int64, len(ids))
                part = np.searchsorted(bounds, doc.fill_null(0).to_numpy(zero_copy_only=False), side="left")
                part = none + first[part] + ((first[part + 1] - first[part]) * crc >> 32)
                part = np.where(doc.is_null(), none * crc >> 32, part)
                held = [mark + zip_.compress(i) for i in ids]
                yield pa.RecordBatch.from_arrays([doc, pa.array(part.astype(np.int32)), pa.array(crc), pa.array(held, pa.binary())], ["doc_id", "part", "crc", "held"])

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        crc, task, out, start = Crc32c(), TaskContext.get(), None, 0
        shard = task.partitionId()
        rows = ((d.as_py(), h.as_py()) for b in batches for d, h in zip(b.column("doc_id"), b.column("held")))
        for run in _uncompressed(rows):
            if out is None:
                out = Commit(f"{root}/shard-{shard:08d}.rec", task.taskAttemptId())
            records = frame([pack(d, ids, width) for d, width, ids in run], crc)
            tokens = np.array([len(ids) // width for _, width, ids in run], np.int64)
            sizes = np.fromiter(map(len, records), np.int64, len(records))
            at = out.write(b"".join(records)) + np.cumsum(sizes) - sizes
            starts = start + np.cumsum(tokens) - tokens
            start += int(tokens.sum())
            yield pa.RecordBatch.from_arrays([pa.array([shard] * len(run), pa.int32()), pa.array([d for d, _, _ in run], pa.int64()), *map(pa.array, (at, sizes, starts, tokens))], ["shard", "doc_id", "offset", "length", "start", "n_tokens"])
        if out is not None:
            out.done()

    encoded = docs.select("doc_id", "text").mapInArrow(encode, "doc_id long, part int, crc long, held binary")
    ordered = encoded.repartitionById(shards, F.col("part")).sortWithinPartitions("doc_id", "crc").select("doc_id", "held")
    index = ordered.mapInArrow(store, "shard int, doc_id long, offset long, length long, start long, n_tokens long")
    return root, materialise(index, "tokens-index")


def read(root: str, index: DataFrame) -> DataFrame:
    """Per record, from the shards: shard, doc_id, start (in the shard), n_tokens and ids."""
    return _read(root, index, "ids array<long>", lambda ids: pa.array([i.astype(np.int64) for i in ids], pa.list_(pa.int64())))


def _read(root: str, index: DataFrame, column: str, made) -> DataFrame:
    spark = index.sparkSession
    name = column.split()[0]

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        crc, opened_as, file = Crc32c(), None, None
        for b in batches:
            shard, offset, length, start = (b.column(c).to_numpy() for c in ("shard", "offset", "length", "start"))
            at = 0
            while at < len(shard):
                # Neighbouring records are fetched by one read of bounded size.
                to = at + 1
                while to < len(shard) and shard[to] == shard[at] and offset[to] == offset[to - 1] + length[to - 1] and offset[to] + length[to] - offset[at] <= READ_BYTES:
                    to += 1
                if opened_as != shard[at]:
                    fs, path = opened(f"{root}/shard-{shard[at]:08d}.rec")
                    opened_as, file = shard[at], fs.open_input_file(path)
                block = file.read_at(int(offset[to - 1] + length[to - 1] - offset[at]), int(offset[at]))
                near = (offset[at:to] - offset[at]).tolist()
                rows = [unpack(d) for d in unframe([block[o : o + n] for o, n in zip(near, length[at:to].tolist())], crc)]
                ids = [i for _, i in rows]
                yield pa.RecordBatch.from_arrays([pa.array(shard[at:to]), pa.array([d for d, _ in rows], pa.int64()), pa.array(start[at:to]), pa.array([len(i) for i in ids], pa.int64()), made(ids)], ["shard", "doc_id", "start", "n_tokens", name])
                at = to

    spread = index.select("shard", "offset", "length", "start").repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "shard", F.floor(F.col("offset") / (32 << 20)))
    return spread.sortWithinPartitions("shard", "offset").mapInArrow(fetch, f"shard int, doc_id long, start long, n_tokens long, {column}")


def shard_starts(index: DataFrame) -> DataFrame:
    """Per shard (one row for each task that wrote one) the tokens of all shards before it."""
    totals = sorted((r["shard"], r["n"]) for r in index.groupBy("shard").agg(F.sum("n_tokens").alias("n")).collect())
    before = np.cumsum([0] + [n for _, n in totals]).tolist()
    return index.sparkSession.createDataFrame([(s, b) for (s, _), b in zip(totals, before)], "shard int, before long")


def op3_tokenbin(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quietcells import _tokenizer_assets

    root, index = write(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    crcs = _read(root, index, "ids_crc32 long", lambda ids: pa.array([zlib.crc32(i.astype("<u4").tobytes()) for i in ids], pa.int64()))
    whole = crcs.join(F.broadcast(shard_starts(index)), "shard")
    return whole.select("doc_id", (F.col("before") + F.col("start")).alias("start"), "n_tokens", "ids_crc32")
