"""Media columns: AVI motion-JPEG clips.

Reading: the RIFF tree is parsed, frames are found through the ``idx1`` index (or by
walking ``movi`` where it is missing), and every frame is an intra picture that is
decoded on its own: baseline JPEG, one or more components with sampling factors, any
restart interval.  All restart intervals of all pictures of a batch are decoded
side by side as lanes of array operations.

Shots: consecutive frames are compared by the distance of their brightness histograms;
a cut is set where the distance exceeds the mean plus ``CUT_SIGMAS`` standard
deviations of the ``CUT_WINDOW`` distances before it that were no cuts, and a floor.  Every shot is a clip
row with times from the frame rate.

Writing: bytes are stored losslessly as quantised coefficients, JPEG's unit: 64 bytes
are the coefficients of one 8 x 8 block (byte - 128, zigzag order), all quantisation
steps are 1, and every block is a restart interval.  Frames have up to
``BLOCKS_PER_FRAME`` blocks in rows of ``BLOCKS_WIDE``.

Defined cases: a null text is an empty one, stored as one block of zero bytes; equal
texts have equal containers; a broken container or picture raises a ``ValueError`` that
says what is wrong; a very long text is one container, so it must fit into a task; ties in a
frame's distance to the threshold are no cuts; columns other than doc_id and text are not
read; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ._base import materialise, small_batches, table

BLOCK = 64
BLOCKS_WIDE = 8
BLOCKS_PER_FRAME = 64
RATE = 25
BINS = 16
CUT_SIGMAS = 3.0
CUT_WINDOW = 12
CUT_FLOOR = 0.25
#: Blocks encoded at once, and restart intervals decoded side by side.
ENCODED = 1 << 10
LANES = 1 << 13


def zigzag() -> np.ndarray:
    """Natural position of the k-th coefficient: anti-diagonals, in turn upwards and downwards."""
    cells = [(r, c) for r in range(8) for c in range(8)]
    cells.sort(key=lambda rc: (sum(rc), rc[0] if sum(rc) % 2 else rc[1]))
    return np.array([8 * r + c for r, c in cells])


ZIGZAG = zigzag()


# Huffman tables of the writer: code length -> symbols.  Values of up to 8 bits without
# zeros before them and the end of block have 4-bit codes, all other symbols 9-bit codes.
def own_tables() -> tuple[dict[int, list[int]], dict[int, list[int]]]:
    short = [0x00, *range(0x01, 0x09)]
    rest = [0xF0, *[run << 4 | size for run in range(1, 16) for size in range(1, 9)]]
    return {4: list(range(12))}, {4: short, 9: rest}


def canonical(lengths: dict[int, list[int]]) -> dict[int, tuple[int, int]]:
    """symbol -> (code, length)."""
    codes, code, last = {}, 0, 0
    for n in sorted(lengths):
        code <<= n - last
        last = n
        for s in lengths[n]:
            codes[s] = (code, n)
            code += 1
    return codes


def _segment(mark: int, data: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, mark, len(data) + 2) + data


def _dht(kind: int, lengths: dict[int, list[int]]) -> bytes:
    return bytes([kind, *[len(lengths.get(n, ())) for n in range(1, 17)], *[s for n in sorted(lengths) for s in lengths[n]]])


class Encoder:
    """Blocks of 64 bytes to the entropy-coded bytes of their restart intervals."""

    def __init__(self) -> None:
        dc, ac = own_tables()
        self.dc, self.ac = (np.zeros((256, 2), np.int64) for _ in range(2))
        for t, lengths in ((self.dc, dc), (self.ac, ac)):
            for s, (code, n) in canonical(lengths).items():
                t[s] = code, n
        self.size = np.array([abs(v).bit_length() for v in range(-128, 128)])
        tables = _segment(0xC4, _dht(0x00, dc) + _dht(0x10, ac))
        self.head = b"\xff\xd8" + _segment(0xDB, bytes([0]) + bytes([1]) * 64) + tables + _segment(0xDD, struct.pack(">H", 1))
        self.scan = _segment(0xDA, bytes([1, 1, 0x00, 0, 63, 0]))

    def intervals(self, blocks: np.ndarray) -> list[bytes]:
        """Stuffed bytes of each block, without restart markers."""
        n = len(blocks)
        value = blocks.astype(np.int64) - 128
        size = self.size[blocks]
        bits = np.where(value < 0, value + (1 << size) - 1, value)
        # Zeros before each coefficient, from the last nonzero one (the first coefficient counts as one).
        place = np.arange(64)
        solid = (value != 0) | (place == 0)
        before = np.maximum.accumulate(np.where(solid, place, 0), axis=1)
        run = place[1:] - before[:, :-1] - 1
        runs = np.concatenate((np.zeros((n, 1), np.int64), run), axis=1)
        skips = runs >> 4
        symbol = (runs & 15) << 4 | size
        code = np.where(place == 0, self.dc[size, 0], self.ac[symbol, 0])
        length = np.where(place == 0, self.dc[size, 1], self.ac[symbol, 1])
        code, length = code << size | bits, length + size
        zrl, zrl_length = self.ac[0xF0]
        for k in range(1, 4):
            more = skips >= k
            code = np.where(more, zrl << length | code, code)
            length = np.where(more, length + zrl_length, length)
        length[~solid] = 0
        # End of block where zeros are left, then ones up to a whole byte.
        eob, eob_length = self.ac[0]
        ends = before[:, -1] < 63
        code = np.concatenate((code, np.where(ends, eob, 0)[:, None], np.full((n, 1), 127)), axis=1)
        length = np.concatenate((length, np.where(ends, eob_length, 0)[:, None], np.zeros((n, 1), np.int64)), axis=1)
        fill = -length.sum(axis=1) % 8
        length[:, -1] = fill
        code[:, -1] = (1 << fill) - 1
        total = length.sum(axis=1) // 8
        code, length = code.ravel(), length.ravel()
        used = length > 0
        code, length = code[used], length[used]
        end = np.cumsum(length)
        # Every bit of a code is its value shifted right by the bits that follow it in the code.
        after = np.repeat(end.astype(np.int32), length) - np.arange(1, end[-1] + 1, dtype=np.int32)
        data = np.packbits(np.repeat(code, length) >> after & 1 > 0)
        # A zero byte follows every byte of ones.
        full = data == 0xFF
        stuffed = np.repeat(data, 1 + full)
        at = np.flatnonzero(full) + np.arange(1, full.sum() + 1)
        stuffed[at] = 0
        extra = np.concatenate(([0], np.cumsum(full)))
        cut = np.concatenate(([0], np.cumsum(total)))
        cut = (cut + extra[cut]).tolist()
        held = stuffed.tobytes()
        return [held[a:b] for a, b in zip(cut, cut[1:])]

    def picture(self, parts: list[bytes], wide: int, high: int) -> bytes:
        """A picture of wide x high blocks from their intervals."""
        frame = _segment(0xC0, struct.pack(">BHHB", 8, high * 8, wide * 8, 1) + bytes([1, 0x11, 0]))
        body = b"".join(p + bytes([0xFF, 0xD0 + k % 8]) for k, p in enumerate(parts[:-1])) + parts[-1]
        return self.head + frame + self.scan + body + b"\xff\xd9"


def _chunk(name: bytes, data: bytes) -> bytes:
    return name + struct.pack("<I", len(data)) + data + b"\0" * (len(data) % 2)


def container(frames: list[bytes], wide: int, high: int, rate: int = RATE, note: bytes = b"") -> bytes:
    """An AVI file of motion-JPEG frames of wide x high pixels, with an index; ``note`` is kept as a comment."""
    largest = max(map(len, frames), default=0)
    avih = struct.pack("<14I", 1_000_000 // rate, largest * rate, 0, 0x10, len(frames), 0, 1, largest, wide, high, 0, 0, 0, 0)
    strh = b"vidsMJPG" + struct.pack("<IHHIIIIIIIIHHHH", 0, 0, 0, 0, 1, rate, 0, len(frames), largest, 0xFFFFFFFF, 0, 0, 0, wide, high)
    strf = struct.pack("<IiiHH4sIiiII", 40, wide, high, 1, 24, b"MJPG", wide * high * 3, 0, 0, 0, 0)
    head = _chunk(b"LIST", b"hdrl" + _chunk(b"avih", avih) + _chunk(b"LIST", b"strl" + _chunk(b"strh", strh) + _chunk(b"strf", strf)))
    info = _chunk(b"LIST", b"INFO" + _chunk(b"ICMT", note)) if note else b""
    body, index, at = [], [], 4
    for f in frames:
        body.append(_chunk(b"00dc", f))
        index.append(b"00dc" + struct.pack("<III", 0x10, at, len(f)))
        at += len(body[-1])
    return _chunk(b"RIFF", b"AVI " + head + info + _chunk(b"LIST", b"movi" + b"".join(body)) + _chunk(b"idx1", b"".join(index)))


@dataclass
class Clip:
    """What a container holds: frame data in order, size, rate and its comment."""

    wide: int = 0
    high: int = 0
    rate: float = RATE
    frames: list[bytes] = field(default_factory=list)
    note: bytes = b""


def _chunks(data: bytes, at: int, end: int) -> Iterator[tuple[bytes, int, int]]:
    while at + 8 <= end:
        name, size = data[at : at + 4], struct.unpack_from("<I", data, at + 4)[0]
        if at + 8 + size > end:
            raise ValueError(f"chunk {name!r} is longer than what holds it")
        yield name, at + 8, at + 8 + size
        at += 8 + size + size % 2


def parse(data: bytes) -> Clip:
    """Parses an AVI file; frames of the first video stream, through the index where there is one."""
    if data[:4] != b"RIFF" or data[8:12] != b"AVI ":
        raise ValueError("not an AVI file")
    clip, movi, index, streams = Clip(), None, None, []
    stack = [(12, 8 + struct.unpack_from("<I", data, 4)[0])]
    while stack:
        for name, at, end in _chunks(data, *stack.pop()):
            if name == b"LIST" and data[at : at + 4] == b"movi":
                movi = movi or (at, end)
            elif name == b"LIST":
                stack.append((at + 4, end))
            elif name == b"avih":
                micros, clip.wide, clip.high = struct.unpack_from("<I", data, at)[0], *struct.unpack_from("<II", data, at + 32)
                clip.rate = 1e6 / micros if micros else RATE
            elif name == b"strh":
                streams.append(data[at : at + 4])
                scale, rate = struct.unpack_from("<II", data, at + 20)
                if streams[-1] == b"vids" and scale and streams.count(b"vids") == 1:
                    clip.rate = rate / scale
            elif name == b"ICMT":
                clip.note = data[at:end]
            elif name == b"idx1":
                index = (at, end)
    if movi is None:
        raise ValueError("no movi list")
    number = streams.index(b"vids") if b"vids" in streams else 0
    wanted = {b"%02ddc" % number, b"%02ddb" % number}
    if index:
        entries = [(data[p : p + 4], *struct.unpack_from("<II", data, p + 8)) for p in range(index[0], index[1] - 15, 16)]
        # Offsets count from the movi mark or from the file's start, as the first entry shows.
        base = movi[0] if entries and data[movi[0] + entries[0][1] : movi[0] + entries[0][1] + 4] == entries[0][0] else 0
        for name, offset, size in entries:
            if name in wanted:
                if data[base + offset : base + offset + 4] != name or base + offset + 8 + size > len(data):
                    raise ValueError("the index does not match the frames")
                clip.frames.append(data[base + offset + 8 : base + offset + 8 + size])
    else:
        todo = [(movi[0] + 4, movi[1])]
        while todo:
            for name, at, end in _chunks(data, *todo.pop()):
                if name in wanted:
                    clip.frames.append(data[at:end])
                elif name == b"LIST":
                    todo.append((at + 4, end))
    return clip


@dataclass
class Picture:
    """A parsed baseline picture: geometry, tables and the entropy-coded bytes of its scan."""

    wide: int
    high: int
    parts: list[tuple[int, int, int, int, int]]  # horizontal and vertical sampling, quantisation, DC and AC tables
    steps: dict[int, np.ndarray]
    codes: dict[int, bytes]
    interval: int
    scan: bytes

    @property
    def grid(self) -> tuple[int, int]:
        """Minimum coded units across and down."""
        h, v = max(p[0] for p in self.parts), max(p[1] for p in self.parts)
        if len(self.parts) == 1:
            h = v = 1
        return -(-self.wide // (8 * h)), -(-self.high // (8 * v))


def parse_picture(data: bytes) -> Picture:
    if data[:2] != b"\xff\xd8":
        raise ValueError("not a JPEG picture")
    at, steps, codes, interval, frame = 2, {}, {}, 0, None
    while at + 4 <= len(data):
        if data[at] != 0xFF:
            raise ValueError("a marker is missing")
        mark = data[at + 1]
        if mark == 0xFF:
            at += 1
            continue
        size = struct.unpack_from(">H", data, at + 2)[0]
        body = data[at + 4 : at + 2 + size]
        at += 2 + size
        if mark == 0xDB:
            p = 0
            while p < len(body):
                wide = body[p] >> 4
                steps[body[p] & 15] = np.frombuffer(body, ">u2" if wide else "u1", 64, p + 1).astype(np.int64)
                p += 1 + 64 * (1 + wide)
        elif mark == 0xC4:
            p = 0
            while p < len(body):
                n = sum(body[p + 1 : p + 17])
                codes[body[p]] = bytes(body[p + 1 : p + 17 + n])
                p += 17 + n
        elif mark == 0xDD:
            interval = struct.unpack(">H", body)[0]
        elif mark in (0xC0, 0xC1):
            bits, high, wide, n = struct.unpack_from(">BHHB", body)
            if bits != 8:
                raise ValueError("samples are not of 8 bits")
            frame = (wide, high, {body[6 + 3 * k]: (body[7 + 3 * k] >> 4, body[7 + 3 * k] & 15, body[8 + 3 * k]) for k in range(n)})
        elif 0xC0 <= mark <= 0xCF and mark not in (0xC4, 0xC8, 0xCC):
            raise ValueError("only baseline pictures are decoded")
        elif mark == 0xDA:
            if frame is None or body[0] != len(frame[2]):
                raise ValueError("the scan does not hold all components")
            parts = [(*frame[2][body[1 + 2 * k]], body[2 + 2 * k] >> 4, body[2 + 2 * k] & 15) for k in range(body[0])]
            end = data.rfind(b"\xff\xd9", at)
            return Picture(frame[0], frame[1], parts, steps, codes, interval, data[at : end if end >= 0 else len(data)])
    raise ValueError("no scan")


class Decoder:
    """Entropy-decodes pictures; each restart interval is a lane."""

    def __init__(self) -> None:
        self.tables: dict[bytes, np.ndarray] = {}

    def table(self, spec: bytes) -> np.ndarray:
        """Symbol << 8 | length for every 16 bits that can follow; 0 where no code matches."""
        if spec not in self.tables:
            look, code, p = np.zeros(1 << 16, np.int64), 0, 16
            for n in range(1, 17):
                for _ in range(spec[n - 1]):
                    look[code << (16 - n) : (code + 1) << (16 - n)] = spec[p] << 8 | n
                    code, p = code + 1, p + 1
                code <<= 1
            self.tables[spec] = look
        return self.tables[spec]

    def coefficients(self, pictures: list[Picture]) -> list[list[np.ndarray]]:
        """Per picture and component: quantised coefficients (blocks in coded order, 64, zigzag order)."""
        out: list[list[np.ndarray] | None] = [None] * len(pictures)
        alike: dict[tuple, list[int]] = {}
        for k, p in enumerate(pictures):
            alike.setdefault((tuple(p.parts), tuple(sorted(p.codes.items())), p.interval, p.grid if not p.interval else 0), []).append(k)
        for group in alike.values():
            for k, planes in zip(group, self._group([pictures[k] for k in group])):
                out[k] = planes
        return out

    def _group(self, pictures: list[Picture]) -> list[list[np.ndarray]]:
        first = pictures[0]
        units = np.array([p.grid[0] * p.grid[1] for p in pictures])
        step = first.interval or int(units.max())
        plan = [(c, dc, ac) for c, (h, v, _, dc, ac) in enumerate(first.parts) for _ in range(h * v if len(first.parts) > 1 else 1)]
        # One buffer of all scans; markers end lanes, stuffed zeros go.
        raw = np.frombuffer(b"".join(p.scan + b"\xff\xd0" for p in pictures), np.uint8)
        ones = np.flatnonzero(raw[:-1] == 0xFF)
        marks = ones[(raw[ones + 1] >= 0xD0) & (raw[ones + 1] <= 0xD7)]
        keep = np.ones(len(raw), bool)
        keep[ones[raw[ones + 1] == 0] + 1] = False
        keep[marks] = keep[marks + 1] = False
        place = np.concatenate(([0], np.cumsum(keep)))
        data = np.concatenate((raw[keep], np.full(8, 0xFF, np.uint8))).astype(np.uint64)
        start = place[np.concatenate(([0], marks[:-1] + 2))]
        lanes = -(-units // step)
        if len(start) != lanes.sum():
            raise ValueError("restart markers do not match the picture's size")
        stop = place[marks]
        window = sum(data[k : len(data) - 7 + k] << np.uint64(8 * (7 - k)) for k in range(8)).astype(np.uint64)
        nth = np.arange(lanes.sum()) - np.repeat(np.cumsum(lanes) - lanes, lanes)
        todo = np.minimum(step, np.repeat(units, lanes) - nth * step)
        values = np.zeros((lanes.sum(), step, len(plan), 64), np.int16)
        for lo in range(0, len(start), LANES):
            self._lanes(window, start[lo : lo + LANES], stop[lo : lo + LANES], todo[lo : lo + LANES], plan, first, values[lo : lo + LANES])
        planes = []
        for lane, n, u in zip(np.cumsum(lanes) - lanes, lanes, units):
            own = values[lane : lane + n].reshape(-1, len(plan), 64)[:u]
            planes.append([own[:, [i for i, x in enumerate(plan) if x[0] == c]].reshape(-1, 64) for c in range(len(first.parts))])
        return planes

    def _lanes(self, window, start, stop, todo, plan, picture, values) -> None:
        at = start.astype(np.int64) * 8
        last = np.zeros((len(start), len(picture.parts)), np.int64)
        every = np.arange(len(start))
        for unit in range(int(todo.max()) if len(todo) else 0):
            live = every[todo > unit]
            for b, (c, dc, ac) in enumerate(plan):
                symbol, value, at[live] = self._next(window, at[live], self.table(picture.codes[dc]))
                last[live, c] += value
                values[live, unit, b, 0] = last[live, c]
                look, on, k = self.table(picture.codes[0x10 | ac]), live, np.ones(len(live), np.int64)
                while len(on):
                    symbol, value, at[on] = self._next(window, at[on], look)
                    run, size = symbol >> 4, symbol & 15
                    k = np.where((size == 0) & (run < 15), 64, k + run)
                    if k.max(initial=0) > 64 or (k[size > 0] > 63).any():
                        raise ValueError("a block runs over its end")
                    put = size > 0
                    values[on[put], unit, b, k[put]] = value[put]
                    k = k + 1
                    more = k < 64
                    on, k = on[more], k[more]
        if (at > stop * 8).any():
            raise ValueError("a restart interval is too short")

    @staticmethod
    def _next(window, at, look):
        """Symbol, the value of its extra bits and the next position of each lane."""
        ahead = window[np.minimum(at >> 3, len(window) - 1)] << (at & 7).astype(np.uint64)
        found = look[(ahead >> np.uint64(48)).astype(np.int64)]
        length, symbol = found & 255, found >> 8
        if not length.all():
            raise ValueError("no code matches")
        size = symbol & 15
        bits = ((ahead << length.astype(np.uint64)) >> np.uint64(40)).astype(np.int64) >> (24 - size)
        value = np.where(bits < (1 << size) >> 1, bits - (1 << size) + 1, bits)
        return symbol, value, at + length + size


def _basis() -> np.ndarray:
    k, x = np.meshgrid(np.arange(8), np.arange(8), indexing="ij")
    return (np.where(k == 0, np.sqrt(1 / 8), 0.5) * np.cos((2 * x + 1) * k * np.pi / 16)).astype(np.float32)


BASIS = _basis()


def samples(planes: list[np.ndarray], picture: Picture, part: int = 0) -> np.ndarray:
    """Blocks of 8-bit samples (n, 8, 8) of a component, by the inverse cosine transform."""
    natural = np.zeros((len(planes[part]), 64), np.float32)
    natural[:, ZIGZAG] = planes[part] * picture.steps[picture.parts[part][2]].astype(np.float32)
    pixels = BASIS.T @ natural.reshape(-1, 8, 8) @ BASIS + 128
    return np.clip(np.rint(pixels), 0, 255).astype(np.uint8)


def histogram(blocks: np.ndarray) -> np.ndarray:
    return np.bincount((blocks.reshape(-1) >> 4), minlength=BINS) / max(1, blocks.size)


def shots(histograms: np.ndarray) -> list[int]:
    """First frames of the shots of a clip."""
    if not len(histograms):
        return []
    distance = np.abs(np.diff(histograms, axis=0)).sum(axis=1) / 2
    cuts, quiet = [0], []
    for k, d in enumerate(distance):
        past = np.array(quiet[-CUT_WINDOW:])
        if d > (max(CUT_FLOOR, past.mean() + CUT_SIGMAS * past.std()) if len(past) else CUT_FLOOR):
            cuts.append(k + 1)
        else:
            quiet.append(d)
    return cuts


def stored(texts: list[bytes], encoder: Encoder) -> list[bytes]:
    """The containers of payloads, each a positive multiple of 64 bytes."""
    joined = np.frombuffer(b"".join(texts), np.uint8).reshape(-1, BLOCK)
    intervals: list[bytes] = []
    for lo in range(0, len(joined), ENCODED):
        intervals += encoder.intervals(joined[lo : lo + ENCODED])
    out, at, blank = [], 0, None
    for t in texts:
        n = len(t) // BLOCK
        own = intervals[at : at + n]
        at += n
        high = min(BLOCKS_PER_FRAME // BLOCKS_WIDE, -(-n // BLOCKS_WIDE))
        per = high * BLOCKS_WIDE
        if n % per:
            blank = blank or encoder.intervals(np.full((1, BLOCK), 128, np.uint8))[0]
            own = own + [blank] * (-n % per)
        frames = [encoder.picture(own[k : k + per], BLOCKS_WIDE, high) for k in range(0, len(own), per)]
        out.append(container(frames, BLOCKS_WIDE * 8, high * 8, note=b"%d" % len(t)))
    return out


def decoded(media: list[bytes], decoder: Decoder) -> list[tuple[Clip, bytes, np.ndarray]]:
    """Per container: its clip, the bytes kept as coefficients, and the histograms of its frames."""
    try:
        clips = [parse(m) for m in media]
        pictures = [parse_picture(f) for c in clips for f in c.frames]
        planes = decoder.coefficients(pictures)
    except (struct.error, IndexError) as e:
        raise ValueError("a container or picture ends too early") from e
    shown = np.array([histogram(samples(p, pic)) for p, pic in zip(planes, pictures)]).reshape(-1, BINS)
    out, at = [], 0
    for c in clips:
        n = len(c.frames)
        kept = b"".join((p[0] + 128).astype(np.uint8).tobytes() for p in planes[at : at + n])
        out.append((c, kept[: int(c.note)] if c.note.isdigit() else kept, shown[at : at + n]))
        at += n
    return out


def padded(data: bytes) -> bytes:
    return data + b"\0" * (-len(data) % BLOCK if data else BLOCK)


def _runs(sizes: list[int], most: int) -> Iterator[tuple[int, int]]:
    lo, held = 0, 0
    for k, n in enumerate(sizes):
        held += n
        if held >= most:
            yield lo, k + 1
            lo, held = k + 1, 0
    if lo < len(sizes):
        yield lo, len(sizes)


def with_media(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes and media (the container of the text's bytes)."""
    small_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder()
        for b in batches:
            raw = [(t.as_py() or "").encode("utf-8", "replace") for t in b.column("text")]
            for lo, hi in _runs([len(r) for r in raw], LANES * BLOCK):
                media = stored([padded(r) for r in raw[lo:hi]], encoder)
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(lo, hi - lo), pa.array([len(r) for r in raw[lo:hi]], pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"])

    return docs.select("doc_id", "text").mapInArrow(store, f"doc_id {kind}, n_bytes long, media binary")


def clips(rows: DataFrame, key: str = "doc_id", media: str = "media") -> DataFrame:
    """One row per shot of the clips in a media column: key, shot, first_frame, n_frames, start_ms, end_ms."""
    small_batches(rows.sparkSession)
    kind = rows.schema[key].dataType.simpleString()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder()
        for b in batches:
            for lo in range(0, b.num_rows, 16):
                part = b.slice(lo, 16)
                out = []
                found = decoded([m.as_py() for m in part.column(media) if m.is_valid], decoder)
                keys = [k.as_py() for k, m in zip(part.column(key), part.column(media)) if m.is_valid]
                for k, (clip, _, shown) in zip(keys, found):
                    first = shots(shown)
                    for n, (a, z) in enumerate(zip(first, [*first[1:], len(clip.frames)])):
                        out.append((k, n, a, z - a, round(1000 * a / clip.rate), round(1000 * z / clip.rate)))
                columns = list(zip(*out)) or [()] * 6
                yield pa.RecordBatch.from_arrays([pa.array(columns[0], part.column(key).type), *[pa.array(c, pa.int64()) for c in columns[1:]]], [key, "shot", "first_frame", "n_frames", "start_ms", "end_ms"])

    return rows.select(key, media).mapInArrow(cut, f"{key} {kind}, shot long, first_frame long, n_frames long, start_ms long, end_ms long")


def digests(rows: DataFrame) -> DataFrame:
    """Per row of ``with_media``: what its container gives back, and a feature string of its shots and mean histogram."""
    kind = rows.schema["doc_id"].dataType.simpleString()

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder()
        for b in batches:
            media = [m.as_py() for m in b.column("media")]
            for lo, hi in _runs([len(m) for m in media], LANES * BLOCK):
                found, out = decoded(media[lo:hi], decoder), []
                for m, (clip, payload, shown) in zip(media[lo:hi], found):
                    times = [round(1000 * k / clip.rate) for k in shots(shown)]
                    bright = ",".join(f"{x:.4f}" for x in shown.mean(axis=0))
                    feature = f"frames={len(clip.frames)};shots={','.join(map(str, times))};histogram={bright}"
                    out.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-BLOCK:]), len(m), hashlib.sha256(m).hexdigest(), feature))
                size, sha, tail, media_size, media_sha, feature = zip(*out)
                yield pa.RecordBatch.from_arrays(
                    [b.column("doc_id").slice(lo, hi - lo), b.column("n_bytes").slice(lo, hi - lo), pa.array(size, pa.int64()), pa.array(sha), pa.array(tail, pa.int64()), pa.array(media_size, pa.int64()), pa.array(media_sha), pa.array(feature)],
                    ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"],
                )

    return rows.mapInArrow(check, f"doc_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def op7_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The containers are written to the shared folder, compressed, and their features come from what is read back."""
    return digests(materialise(with_media(table(spark, sf_dir, "documents")), "media", "zstd"))
