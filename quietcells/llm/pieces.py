"""SentencePiece encoding and decoding by a max-plus parallel scan.

The given model merges greedily, which is no sum of scores; it is a best path all the
same.  A sequence of pieces is the merge rule's result exactly if every two neighbours
stay apart when the rule is applied to the two alone.  So a segmentation scores 0 if all
its neighbours are compatible and minus infinity if not, and one path scores 0: the ids
of the sentencepiece library.  (Summing the file's scores instead gives other ids.)

A text is cut into chunks.  A chunk's transfer matrix holds, for every boundary state it
can be entered in and left in (the piece that ends at or reaches over the boundary), the
best score in between.  Matrices are combined by max-plus products, which are
associative, so steps make a chunk's matrix and chunks a text's; products from both ends
give the state at every boundary, after which every chunk is backtraced on its own.

Texts of more than ``GIANT`` bytes are spread over the cluster: their chunks of about
``SPAN`` characters are rows, one pass over them makes the matrices, the small matrices of a
text meet in one task, and a second pass backtraces every chunk from its two states.  A
task does the same inside a chunk, in steps of ``STEP`` characters.  Where a boundary lies
between two characters that no piece holds side by side (as before a word, or at a line
break) the only state is the start itself and the matrix is a single number, so the chunks of
most texts are words or parts of words; equal ones are scanned once for each worker.
All chunks and entry states of a scan advance together as lanes.

The vocabulary is a SentencePiece model file of the merging kind; nothing is trained.
Characters outside it become byte pieces.  Normalisation is the identity with a dummy
prefix and word marks for spaces, as the given file asks.

Defined cases: null and empty texts have no ids; word marks in a text decode to spaces
(the file's own ambiguity), reported by ``exact`` = false; equal texts and repeated rows get
equal ids, and no path ties with another, since one path alone scores 0; the ids of a very long
text are put together into one row, which must fit into a task; of the columns to carry, those
named like a result give way to it; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._base import aliased, materialise, small_batches, table, worker_state
from .tokenbin import SIGNS, blocks, gathered

#: Texts of more bytes are cut into chunks that are rows of their own, of about SPAN characters.
GIANT = 1 << 16
SPAN = 1 << 15
#: Words of more characters are cut into chunks of STEP characters.
WORD = 40
STEP = 256
#: A boundary moves back over so many characters to one that no piece reaches over.
MOVE = 64
#: Whole words are scanned in runs of about this many characters, lanes of chunks in runs of so many lanes.
RUN_CHARS = 1 << 16
RUN_LANES = 1 << 12
#: Bytes of text whose words are looked up at once.
BLOCK_BYTES = 2 << 20
#: Bytes of words and their ids that a worker remembers, twice; WORD_BYTES is what Python adds to each.
CACHED_BYTES = 24 << 20
WORD_BYTES = 180
LETTERS = "A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff"
RESULTS = ("ids", "n_pieces", "exact")
MARK = "▁"
#: Stands before a part of a text that does not start with a word mark.
GOES_ON = "\x02"
#: Instead of a piece: no path, the start of a word, a character outside the vocabulary.
NONE, START, UNKNOWN = -3, -2, -1


def merging(path: str):
    """The library's processor for a model file, without a dummy prefix, so that it merges bare strings."""
    import sentencepiece
    from sentencepiece import sentencepiece_model_pb2

    proto = sentencepiece_model_pb2.ModelProto()
    proto.ParseFromString(sentencepiece.SentencePieceProcessor(model_file=path).serialized_model_proto())
    if proto.trainer_spec.model_type != sentencepiece_model_pb2.TrainerSpec.BPE:
        raise ValueError("the model file is not of the merging kind")
    proto.normalizer_spec.add_dummy_prefix = False
    return sentencepiece.SentencePieceProcessor(model_proto=proto.SerializeToString())


class Hashed:
    """A growing table of integers by 64-bit keys; unknown keys give 0."""

    def __init__(self, bits: int = 12) -> None:
        self.bits, self.count = bits, 0
        self.keys, self.values = np.full(1 << bits, -1, np.int64), np.zeros(1 << bits, np.int32)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def put(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Adds distinct keys that are not in the table."""
        if 4 * (self.count + len(keys)) > 1 << self.bits:
            old, held = self.keys[self.keys >= 0], self.values[self.keys >= 0]
            self.__init__((4 * (self.count + len(keys))).bit_length() + 1)
            self.put(old, held)
        self.count += len(keys)
        slot = self._slot(keys)
        while len(keys):
            first = np.zeros(len(keys), bool)
            first[np.unique(slot, return_index=True)[1]] = True
            put = first & (self.keys[slot] < 0)
            self.keys[slot[put]], self.values[slot[put]] = keys[put], values[put]
            keys, values, slot = keys[~put], values[~put], (slot[~put] + 1) & ((1 << self.bits) - 1)

    def get(self, keys: np.ndarray) -> np.ndarray:
        slot = self._slot(keys)
        held = self.keys[slot]
        out = np.where(held == keys, self.values[slot], 0)
        on = np.flatnonzero((held != keys) & (held >= 0))
        while len(on):
            slot[on] = (slot[on] + 1) & ((1 << self.bits) - 1)
            held = self.keys[slot[on]]
            hit = held == keys[on]
            out[on[hit]] = self.values[slot[on[hit]]]
            on = on[~hit & (held >= 0)]
        return out


class Vocabulary:
    """Pieces as a trie with hashed transitions, and their scores."""

    def __init__(self, path: str) -> None:
        sp = self.sp = merging(path)
        self.pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size())]
        self.bytes = np.full(256, sp.unk_id(), np.int32)
        plain: dict[str, int] = {}
        for i, p in enumerate(self.pieces):
            if sp.is_byte(i):
                self.bytes[int(p[3:5], 16)] = i
            elif not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)):
                plain[p] = i
        #: Pieces that the merge rule makes from their own characters.
        self.reached = np.zeros(len(self.pieces), bool)
        for i, ids in zip(plain.values(), sp.encode(list(plain), num_threads=1)):
            self.reached[i] = ids == [i]
        self.pairs = Hashed()
        self.longest = max(map(len, plain), default=1)
        # Neighbours inside some piece: no piece reaches over any other two characters.
        self.inside = {p[k : k + 2] for p in plain for k in range(len(p) - 1)}
        # Only a run of marks may hold a mark after its start: words can be told apart without the scan.
        self.words_apart = all(MARK not in p[1:] or set(p) == {MARK} for p in plain)
        self.lines_apart = not any("\n" in p for p in plain)
        last = [chr(c) for c in range(0x250) if chr(c).isalpha()]
        self.signs = "".join(c for c in SIGNS if not any(x + c in self.inside for x in last))
        nodes, edges = {"": 0}, {}
        for p in plain:
            for k in range(1, len(p) + 1):
                if p[:k] not in nodes:
                    nodes[p[:k]] = len(nodes)
                    edges[nodes[p[: k - 1]] << 21 | ord(p[k - 1])] = nodes[p[:k]]
        self.piece = np.full(len(nodes), -1, np.int32)
        for p, i in plain.items():
            self.piece[nodes[p]] = i
        self.edges = Hashed()
        self.edges.put(np.fromiter(edges, np.int64, len(edges)), np.fromiter(edges.values(), np.int32, len(edges)))
        self.first = np.zeros(0x110000, np.int32)
        for p, n in nodes.items():
            if len(p) == 1:
                self.first[ord(p)] = n

    def matches(self, codes: np.ndarray, room: np.ndarray) -> np.ndarray:
        """For every position and length 1.. (at most ``room`` characters): the piece's id, or NONE; UNKNOWN for a character that is no piece."""
        n, most = len(codes), self.longest
        ident = np.full((n, most), NONE, np.int32)
        at = np.arange(n)
        node = self.first[codes]
        for k in range(most):
            if k:
                on = (room[at] > k) & (node > 0)
                at, node = at[on], node[on]
                node = self.edges.get(node.astype(np.int64) << 21 | codes[at + k])
                on = node > 0
                at, node = at[on], node[on]
                if not len(at):
                    break
            ids = self.piece[node]
            hit = (ids >= 0) & (node > 0)
            ident[at[hit], k] = ids[hit]
        ident[ident[:, 0] == NONE, 0] = UNKNOWN
        return ident

    def compatible(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Do the pieces stay apart?  Pairs that were never seen are put to the merge rule once."""
        out = np.where(right >= 0, self.reached[np.maximum(right, 0)], True)
        both = np.flatnonzero(out & (left >= 0) & (right >= 0))
        key = left[both].astype(np.int64) << 32 | right[both]
        found = self.pairs.get(key)
        if (found == 0).any():
            fresh = np.unique(key[found == 0])
            a, b = (fresh >> 32).tolist(), (fresh & 0xFFFFFFFF).tolist()
            ids = self.sp.encode([self.pieces[x] + self.pieces[y] for x, y in zip(a, b)], num_threads=1)
            self.pairs.put(fresh, np.array([2 if i == [x, y] else 1 for i, x, y in zip(ids, a, b)], np.int32))
            found = self.pairs.get(key)
        out[both] = found == 2
        return out


def words_of(text: str) -> list[str]:
    """The words of a text, each without the mark it starts with; further marks of a run before it stay with it."""
    words = text.split(" ")
    if MARK not in text and "" not in words:
        return words
    pieces = text.replace(" ", MARK).split(MARK)
    words, marks = [], 0
    for p in pieces[:-1]:
        if p:
            words.append(MARK * marks + p)
            marks = 0
        else:
            marks += 1
    return [*words, MARK * marks + pieces[-1]]


def marked(part: str) -> str:
    """The characters of a part as the scan sees them."""
    return part[1:] if part.startswith(GOES_ON) else MARK + part


def named(word: str) -> str:
    """A word as a part; one that starts with the sign of a part that goes on spells its mark out."""
    return GOES_ON + MARK + word if word.startswith(GOES_ON) else word


#: Characters, with those before and after them that a piece may reach.
Chunk = tuple[str, str, str]
#: What a chunk is entered in: characters that the last piece reaches into it, and that piece.
State = tuple[int, int]


class Scanner:
    """Transfer matrices of chunks and their backtraces."""

    def __init__(self, vocabulary: Vocabulary) -> None:
        self.v = vocabulary

    def scan(self, chunks: list[tuple[str, str]], lanes: np.ndarray, offset: np.ndarray, entered: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Per lane, a chunk and an entry state: the last piece of the path to every end (NONE: no path) and its length.

        A chunk comes with the characters after it that a piece may reach.  Its entry state is the piece ``entered`` that ends at ``offset``.
        """
        v, most = self.v, self.v.longest
        length = np.array([len(c) for c, _ in chunks])[lanes]
        full = np.array([len(c) + len(a) for c, a in chunks])
        codes = np.frombuffer("".join(c + a for c, a in chunks).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        base = np.cumsum(full) - full
        ident = v.matches(codes, np.repeat(base + full, full) - np.arange(len(codes)))
        base, full = base[lanes], full[lanes]
        wide = int(full.max(initial=0)) + 1
        # Ends are padded in front, so that reaching back before a lane's start needs no test.
        last = np.full((len(lanes), most + wide), NONE, np.int32)
        back = np.zeros((len(lanes), wide), np.int8)
        last[np.arange(len(lanes)), most + offset] = entered
        order = np.argsort(-full, kind="stable")
        tall = np.searchsorted(-full[order], -np.arange(wide), side="right")
        ks = np.arange(most)
        for end in range(1, wide):
            on = order[: tall[end]]
            on = on[offset[on] < end]
            reach = min(end, most)
            starts = end - 1 - ks[:reach]
            left = last[on[:, None], most + starts]
            right = ident[base[on][:, None] + starts, ks[:reach]]
            # Only pieces that start inside the chunk belong to it.
            lane, k = np.nonzero((left != NONE) & (right != NONE) & (starts[None, :] < length[on][:, None]))
            fit = v.compatible(left[lane, k], right[lane, k])
            lane, k = lane[fit], k[fit]
            last[on[lane], most + end] = right[lane, k]
            back[on[lane], end] = k + 1
        return last[:, most:], back

    def states(self, before: str, after: str) -> list[State]:
        """The states at the boundary between two texts."""
        if not before or not after or before[-1] + after[0] not in self.v.inside:
            return [(0, START)]
        most = self.v.longest
        near = before[-most:] + after[: most - 1]
        at = min(len(before), most)
        codes = np.frombuffer(near.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        start, k = np.nonzero((ident := self.v.matches(codes, len(codes) - np.arange(len(codes)))[:at]) != NONE)
        reach = start + k + 1 - at
        return [(int(r), int(ident[a, b])) for r, a, b in zip(reach, start, k) if r >= 0]

    def cut(self, text: str, size: int, before: str = "", after: str = "") -> list[Chunk]:
        """Chunks of about ``size`` characters with their surroundings; the last is no shorter than a piece may reach."""
        most, ends, at = self.v.longest, [], 0
        while len(text) - at > size + 2 * most:
            end = next((c for c in range(at + size, at + size - min(MOVE, size // 2), -1) if text[c - 1 : c + 1] not in self.v.inside), at + size)
            ends.append(end)
            at = end
        whole, base = before + text + after, len(before)
        places = [(base + a, base + b) for a, b in zip([0, *ends], [*ends, len(text)])]
        return [(whole[a:b], whole[max(0, a - most) : a], whole[b : b + most - 1]) for a, b in places]

    def matrices(self, chunks: list[Chunk]) -> list[tuple[list[State], list[State], np.ndarray]]:
        """Entry states, states at the end and the matrix between them, of every chunk; equal chunks are scanned once."""
        distinct = list(dict.fromkeys(chunks))
        entries = [self.states(before, core + after) for core, before, after in distinct]
        exits = [self.states(before + core, after) for core, before, after in distinct]
        found = [np.full((len(i), len(o)), -np.inf, np.float32) for i, o in zip(entries, exits)]
        lanes = []
        for k, (i, o) in enumerate(zip(entries, exits)):
            if len(i) == len(o) == 1 and i[0][1] == o[0][1] == START:
                found[k][0, 0] = 0  # some path always leads from one certain boundary to another
            else:
                lanes += [(k, n) for n in range(len(i)) if i[n][0] <= len(distinct[k][0])]
        for (k, n), last, _ in self.lanes(distinct, entries, lanes):
            core = len(distinct[k][0])
            for m, (reach, piece) in enumerate(exits[k]):
                if last[core + reach] == piece or piece == START and last[core] != NONE:
                    found[k][n, m] = 0
        at = {c: k for k, c in enumerate(distinct)}
        return [(entries[at[c]], exits[at[c]], found[at[c]]) for c in chunks]

    def lanes(self, chunks: list[Chunk], entries: list[list[State]], some: list[tuple[int, int]]) -> Iterator[tuple[tuple[int, int], np.ndarray, np.ndarray]]:
        """Scans of lanes (chunk, entry state), which come in the order of the chunks."""
        for lo in range(0, len(some), RUN_LANES):
            part = some[lo : lo + RUN_LANES]
            used = list(dict.fromkeys(k for k, _ in part))
            place = {k: i for i, k in enumerate(used)}
            last, back = self.scan(
                [(chunks[k][0], chunks[k][2]) for k in used],
                np.array([place[k] for k, _ in part]),
                np.array([entries[k][n][0] for k, n in part]),
                np.array([entries[k][n][1] for k, n in part]),
            )
            yield from zip(part, last, back)

    def transfer(self, chunk: Chunk, size: int) -> np.ndarray:
        """The matrix of a long chunk: the product of those of its steps."""
        core, before, after = chunk
        return self.total([m for _, _, m in self.matrices(self.cut(core, size, before, after))])

    def total(self, matrices: list[np.ndarray]) -> np.ndarray:
        while len(matrices) > 1:  # neighbours in pairs
            pairs = [self.product(a, b) for a, b in zip(matrices[::2], matrices[1::2])]
            matrices = pairs + matrices[len(pairs) * 2 :]
        return matrices[0]

    def between(self, chunk: Chunk, entry: int, leave: int, size: int) -> list[int]:
        """Ids of the pieces that start in a long chunk, on the path from one of its entry states to one of its states at the end."""
        core, before, after = chunk
        steps = self.cut(core, size, before, after)
        made = self.matrices(steps)
        held = [m for _, _, m in made]
        held[0] = held[0][entry : entry + 1]
        held[-1] = held[-1][:, leave : leave + 1]
        path = self.boundary_states(held)
        path[0], path[-1] = entry, leave
        entries = [i for i, _, _ in made]
        ids: list[int] = []
        for (k, n), last, back in self.lanes(steps, entries, list(enumerate(path[:-1]))):
            text = steps[k][0]
            reach = made[k][1][path[k + 1]][0]
            ids += self.trace(last, back, entries[k][n][0], len(text) + reach, text + steps[k][2])
        return ids

    @staticmethod
    def product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Max-plus product of two matrices."""
        if not (a[np.isfinite(a)].any() or b[np.isfinite(b)].any()):
            # Scores of zero and minus infinity only: a path exists or does not.
            ways = np.isfinite(a).astype(np.float32) @ np.isfinite(b).astype(np.float32)
            return np.where(ways > 0, np.float32(0), np.float32(-np.inf))
        return (a[:, :, None] + b[None, :, :]).max(axis=1)

    @staticmethod
    def boundary_states(matrices: list[np.ndarray]) -> list[int]:
        """The state at each boundary of a run of chunks on the best path; the first and the last boundary have one state."""
        after = [np.zeros(1, np.float32)]
        for m in reversed(matrices[1:]):
            after.append((m + after[-1][None, :]).max(axis=1))
        path, before = [0], np.zeros(1, np.float32)
        for m, rest in zip(matrices[:-1], reversed(after)):
            before = (before[:, None] + m).max(axis=0)
            path.append(int((before + rest).argmax()))
        return [*path, 0]

    def trace(self, last: np.ndarray, back: np.ndarray, entry: int, end: int, chunk: str) -> list[int]:
        """Ids of a lane's pieces, backwards from ``end``; unknown characters become bytes."""
        ids: list[int] = []
        while end > entry:
            i = int(last[end])
            if i == UNKNOWN:
                ids.extend(self.v.bytes[list(chunk[end - 1].encode("utf-8", "surrogatepass"))[::-1]].tolist())
            else:
                ids.append(i)
            end -= int(back[end])
        return ids[::-1]


class Encoder:
    """Texts to ids; equal parts of texts are scanned once for each worker."""

    def __init__(self, path: str, word: int = WORD, step: int = STEP) -> None:
        self.v = Vocabulary(path)
        self.scanner = Scanner(self.v)
        self.word, self.step = word, max(step, 2 * self.v.longest)
        # Parts of the last CACHED_BYTES or more; the older half goes when the newer one is full.
        self.cache: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        self.held = 0

    def _scanned(self, parts: list[str]) -> list[tuple[str, bytes]]:
        """Ids of parts that are entered and left at certain boundaries."""
        parts = sorted(parts, key=len)
        out, lo, held = [], 0, 0
        for k, p in enumerate(parts):
            held += len(p) + 1
            if held >= RUN_CHARS or k == len(parts) - 1:
                some = [marked(x) for x in parts[lo : k + 1]]
                n = len(some)
                last, back = self.scanner.scan([(x, "") for x in some], np.arange(n), np.zeros(n, np.int64), np.full(n, START))
                out += zip(parts[lo : k + 1], self._traces(some, last, back))
                lo, held = k + 1, 0
        return out

    def _traces(self, words: list[str], last: np.ndarray, back: np.ndarray) -> list[bytes]:
        """Backtraces of all lanes together, from their ends."""
        end = np.array([len(w) for w in words])
        lanes = np.arange(len(words))
        steps: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        while len(lanes):
            steps.append((lanes, last[lanes, end], end))
            end = end - back[lanes, end]
            on = end > 0
            lanes, end = lanes[on], end[on]
        count = np.zeros(len(words), np.int64)
        for l, _, _ in steps:
            count[l] += 1
        table = np.full((len(words), max(1, len(steps))), -1, np.int32)
        for l, ids, _ in steps:
            count[l] -= 1
            table[l, count[l]] = ids
        total = np.array([0] * len(words))
        for l, _, _ in steps:
            total[l] += 1
        odd = np.zeros(len(words), bool)
        for l, ids, _ in steps:
            odd[l[ids < 0]] = True
        out = [row[:n].tobytes() for row, n in zip(table, total)]
        for k in np.flatnonzero(odd):
            out[k] = np.array(self.scanner.trace(last[k], back[k], 0, len(words[k]), words[k]), np.int32).tobytes()
        return out

    def giant(self, text: str) -> bytes:
        """Ids of marked text without a certain boundary inside: transfer matrices, combined, then backtraced chunk by chunk."""
        return np.array(self.scanner.between((text, "", ""), 0, 0, self.step), np.int32).tobytes()

    def _remember(self, parts: list[str], ids: list[bytes]) -> None:
        if self.held > CACHED_BYTES:
            self.cache, self.older, self.held = {}, self.cache, 0
        self.cache.update(zip(parts, ids))
        self.held += len("".join(parts)) + len(b"".join(ids)) + WORD_BYTES * len(parts)

    def ids_of(self, parts: list[str]) -> list[bytes]:
        """Ids of distinct parts."""
        found = list(map(self.cache.get, parts))
        if self.older:
            lost = [k for k, i in enumerate(found) if i is None]
            again = [(k, i) for k, i in zip(lost, map(self.older.get, [parts[k] for k in lost])) if i is not None]
            for k, i in again:
                found[k] = i
            self._remember([parts[k] for k, _ in again], [i for _, i in again])
        lost = [k for k, i in enumerate(found) if i is None]
        short = [parts[k] for k in lost if len(parts[k]) < self.word]
        made = dict(self._scanned(short))
        self._remember(list(made), list(made.values()))
        for k in lost:
            found[k] = made[parts[k]] if parts[k] in made else self.giant(marked(parts[k]))
        return found

    def _parts(self, words: pa.Array) -> tuple[pa.Array, np.ndarray]:
        """Distinct parts, and the two of each word: letters and the signs after them, or the whole word and nothing."""
        stem = pc.ascii_rtrim(words, characters=SIGNS)
        tail = pc.replace_substring_regex(words, f"^{GOES_ON}?[{LETTERS}]+", "")
        apart = pc.match_substring_regex(stem, f"^{GOES_ON}?[{LETTERS}]+$")
        first = "".join("\\" + c for c in self.v.signs)
        apart = pc.and_(apart, pc.match_substring_regex(tail, f"^[{first}]" if first else "$^"))
        parts = pa.concat_arrays([pc.if_else(apart, stem, words), pc.binary_join_element_wise(GOES_ON, pc.if_else(apart, tail, ""), "")]).dictionary_encode()
        return parts.dictionary, parts.indices.to_numpy(zero_copy_only=False).reshape(2, len(words))

    def __call__(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts (null: empty), one text after the other, and where each text's start and end."""
        texts = pc.fill_null(texts, "")
        odd = pc.starts_with(texts, " ")
        for test in (pc.ends_with(texts, " "), pc.equal(texts, ""), *(pc.match_substring(texts, x) for x in ("  ", MARK, GOES_ON))):
            odd = pc.or_(odd, test)
        odd = np.flatnonzero(odd.to_numpy(zero_copy_only=False) | (not self.v.words_apart)).tolist()
        plain = pc.replace_with_mask(texts, pa.array(np.isin(np.arange(len(texts)), odd)), pa.array([GOES_ON] * len(odd), texts.type)) if odd else texts
        if self.v.lines_apart:
            plain = pc.replace_substring(plain, "\n", f" {GOES_ON}\n {GOES_ON}")
        lists = pc.split_pattern(plain, " ")
        words = lists.flatten().dictionary_encode()
        distinct, pair = self._parts(words.dictionary)
        # Texts with runs of spaces or with word marks are split by the plain rule; their parts join the others.
        rest = [self.parts_of(texts[k].as_py()) for k in odd]
        names = distinct.to_numpy(zero_copy_only=False).tolist()
        place = {p: i for i, p in enumerate(names)} if rest else {}
        for p in (p for parts in rest for p in parts if p not in place):
            place[p] = len(names)
            names.append(p)
        held = [b"" if p == GOES_ON else i for p, i in zip(names, self.ids_of(names))]
        size = np.fromiter(map(len, held), np.int32, len(held)) // np.int32(4)
        pool = np.frombuffer(b"".join(held), np.int32)
        made, ends = gathered(pool, size, pair.T.ravel())
        made, ends = gathered(made, np.diff(ends[::2]), words.indices.to_numpy(zero_copy_only=False))
        ends = ends[lists.offsets.to_numpy() - lists.offsets[0].as_py()]
        if not odd:
            return made, ends
        parts = [made[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())]
        for k, some in zip(odd, rest):
            parts[k] = gathered(pool, size, np.array([place[p] for p in some], np.int64))[0]
        return np.concatenate(parts), np.concatenate(([0], np.cumsum([len(p) for p in parts])))

    def parts_of(self, text: str) -> list[str]:
        """Parts of any text, by the plain rule."""
        if not text:
            return []
        return list(map(named, words_of(text))) if self.v.words_apart else [named(text.replace(" ", MARK))]

    def chunk_ids(self, chunk: Chunk, entry: int, leave: int) -> bytes:
        """Ids of the pieces that start in a chunk of marked text, between two of its states."""
        core, before, after = chunk
        certain = all(s == [(0, START)] for s in (self.scanner.states(before, core + after), self.scanner.states(before + core, after)))
        if not certain or not self.v.words_apart:
            return np.array(self.scanner.between(chunk, entry, leave, self.step), np.int32).tobytes()
        head, mark, rest = core.partition(MARK)
        parts = ([GOES_ON + head] if head else []) + (list(map(named, words_of(rest))) if mark else [])
        distinct = list(dict.fromkeys(parts))
        ids = dict(zip(distinct, self.ids_of(distinct)))
        return b"".join(map(ids.__getitem__, parts))


class Decoder:
    def __init__(self, vocabulary: Vocabulary) -> None:
        held = [p.replace(MARK, " ").encode() for p in vocabulary.pieces]
        for b, i in enumerate(vocabulary.bytes.tolist()):
            held[i] = bytes([b])
        self.held = held

    def __call__(self, ids: np.ndarray) -> bytes:
        """The text as UTF-8."""
        data = b"".join(map(self.held.__getitem__, ids.tolist()))
        return data[1:] if data[:1] == b" " else data


def held_encoder(model: str) -> tuple[Encoder, Decoder]:
    """The worker process' encoder and decoder for a vocabulary."""
    state = worker_state()
    if ("pieces", model) not in state:
        encoder = Encoder(model)
        state[("pieces", model)] = (encoder, Decoder(encoder.v))
    return state[("pieces", model)]


def encoded(docs: DataFrame, model: str, keep: list[str] | None = None) -> DataFrame:
    """``keep`` columns of docs with ids (their pieces), n_pieces, and exact: whether decoding the ids gives the text back."""
    spark = docs.sparkSession
    small_batches(spark)
    keep = [c for c in (docs.columns if keep is None else keep) if c not in RESULTS]
    held, back = aliased(docs, __text=F.col("text"))
    chosen = {c: a for c, a in zip(docs.columns, held.columns) if c in keep}
    back = [b for c, b in zip(docs.columns, back) if c in keep]
    held = held.select(*chosen.values(), "__text")
    giant = F.coalesce(F.octet_length("__text") > GIANT, F.lit(False))
    whole = _whole(held.where(~giant), model)
    longs = held.where(giant)
    # Whether there are long texts is read from the lengths alone.
    made = whole.unionByName(_spread_out(longs, model)) if not longs.isEmpty() else whole
    return made.select(*back, "ids", "n_pieces", "exact")


def _kinds(rows: DataFrame, columns: list[str]) -> str:
    return "".join(f"`{c}` {rows.schema[c].dataType.simpleString()}, " for c in columns)


def _lists(flat: np.ndarray, ends: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(flat))


def _whole(rows: DataFrame, model: str) -> DataFrame:
    """Texts that a task encodes whole."""
    keep = [c for c in rows.columns if c != "__text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, decoder = held_encoder(model)
        for b in batches:
            at = 0
            for texts in blocks(b.column("__text"), BLOCK_BYTES):
                flat, ends = encoder(texts)
                cuts = ends.tolist()
                exact = [decoder(flat[x:y]) == (t.as_py() or b"") for x, y, t in zip(cuts, cuts[1:], texts.cast(pa.binary()))]
                yield pa.RecordBatch.from_arrays([*(b.column(c).slice(at, len(texts)) for c in keep), _lists(flat, ends), pa.array(np.diff(ends), pa.int64()), pa.array(exact)], [*keep, *RESULTS])
                at += len(texts)

    return rows.mapInArrow(run, f"{_kinds(rows, keep)}ids array<int>, n_pieces long, exact boolean")


def _spread_out(rows: DataFrame, model: str) -> DataFrame:
    """Long texts: chunks as rows, their matrices, the states at all boundaries, and each chunk's pieces."""
    spark = rows.sparkSession
    keep = [c for c in rows.columns if c != "__text"]
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = materialise(rows.withColumn("uid", F.monotonically_increasing_id()), "pieces-long", "zstd")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = held_encoder(model)[0].scanner
        for b in batches:
            for uid, text in zip(b.column("uid"), b.column("__text")):
                chunks = scanner.cut(MARK + text.as_py().replace(" ", MARK), SPAN)
                cores, before, after = zip(*chunks)
                yield pa.RecordBatch.from_arrays([pa.array([uid.as_py()] * len(chunks)), pa.array(range(len(chunks)), pa.int32()), *map(pa.array, (cores, before, after))], ["uid", "no", "core", "before", "after"])

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = held_encoder(model)[0]
        for b in batches:
            found = [encoder.scanner.transfer(c, encoder.step) for c in zip(*(b.column(n).to_pylist() for n in ("core", "before", "after")))]
            yield pa.RecordBatch.from_arrays([b.column("uid"), b.column("no"), pa.array([len(m) for m in found], pa.int32()), pa.array([np.isfinite(m).tobytes() for m in found], pa.binary())], ["uid", "no", "n_in", "matrix"])

    def combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for uid, held in zip(b.column("uid"), b.column("held")):
                matrices = [np.where(np.frombuffer(m["matrix"], bool).reshape(m["n_in"], -1), np.float32(0), np.float32(-np.inf)) for m in held.as_py()]
                path = Scanner.boundary_states(matrices)
                n = len(matrices)
                yield pa.RecordBatch.from_arrays([pa.array([uid.as_py()] * n), pa.array(range(n), pa.int32()), pa.array(path[:-1], pa.int32()), pa.array(path[1:], pa.int32())], ["uid", "no", "entry", "leave"])

    def trace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = held_encoder(model)[0]
        for b in batches:
            for row in b.to_pylist():
                ids = encoder.chunk_ids((row["core"], row["before"], row["after"]), row["entry"], row["leave"])
                yield pa.RecordBatch.from_arrays([pa.array([row["uid"]]), pa.array([row["no"]], pa.int32()), pa.array([ids], pa.binary())], ["uid", "no", "part"])

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = held_encoder(model)[1]
        for b in batches:
            for k in range(b.num_rows):
                ids = np.frombuffer(b"".join(p["part"] for p in b.column("parts")[k].as_py()), np.int32)
                exact = decoder(ids) == b.column("__text")[k].as_py().encode()
                yield pa.RecordBatch.from_arrays([*(b.column(c).slice(k, 1) for c in keep), _lists(ids, np.array([0, len(ids)])), pa.array([len(ids)], pa.int64()), pa.array([exact])], [*keep, *RESULTS])

    chunks = rows.select("uid", "__text").mapInArrow(cut, "uid long, no int, core string, before string, after string")
    chunks = materialise(chunks.repartition(tasks, "uid", "no"), "pieces-chunks", "zstd")
    matrices = chunks.mapInArrow(measure, "uid long, no int, n_in int, matrix binary")
    gather = lambda *columns: F.sort_array(F.collect_list(F.struct(*columns)))
    held = matrices.groupBy("uid").agg(gather("no", "n_in", "matrix").alias("held"))
    states = materialise(held.mapInArrow(combine, "uid long, no int, entry int, leave int"), "pieces-states")
    parts = chunks.join(states, ["uid", "no"]).mapInArrow(trace, "uid long, no int, part binary")
    whole = rows.join(parts.groupBy("uid").agg(gather("no", "part").alias("parts")), "uid")
    return whole.select(*keep, "__text", "parts").mapInArrow(join, f"{_kinds(rows, keep)}ids array<int>, n_pieces long, exact boolean")


def op10_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quietcells import _tokenizer_assets

    found = encoded(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"), ["doc_id"])
    digest = F.crc32(F.array_join("ids", ",").cast("binary"))
    return found.select("doc_id", "n_pieces", digest.alias("ids_crc32"), "exact")
