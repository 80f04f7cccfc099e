"""Baseline JPEG columns: write payloads losslessly, parse and decode scans, thumbnails from DC alone.

The unit that a JPEG keeps exactly is the quantised coefficient, so 64 payload bytes make one 8x8 block: each byte less
128 is one coefficient, in scan order.  Encoding and Huffman decoding both run on whole batches in numpy: restart
intervals are independent, so they are lanes that step through their bits together.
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
from pyspark.sql import functions as F

from quietcount.llm.common import lean, read_documents

#: The typical luminance Huffman tables of the JPEG standard (codes of each length, then symbols).
DC_COUNTS = [0, 1, 5, 1, 1, 1, 1, 1, 1, 0, 0, 0, 0, 0, 0, 0]
DC_SYMBOLS = [0, 1, 2, 3, 4, 5, 6, 7, 8, 9, 10, 11]
AC_COUNTS = [0, 2, 1, 3, 3, 2, 4, 3, 5, 5, 4, 4, 0, 0, 1, 125]
AC_SYMBOLS = [
    0x01, 0x02, 0x03, 0x00, 0x04, 0x11, 0x05, 0x12, 0x21, 0x31, 0x41, 0x06, 0x13, 0x51, 0x61, 0x07,
    0x22, 0x71, 0x14, 0x32, 0x81, 0x91, 0xA1, 0x08, 0x23, 0x42, 0xB1, 0xC1, 0x15, 0x52, 0xD1, 0xF0,
    0x24, 0x33, 0x62, 0x72, 0x82, 0x09, 0x0A, 0x16, 0x17, 0x18, 0x19, 0x1A, 0x25, 0x26, 0x27, 0x28,
    0x29, 0x2A, 0x34, 0x35, 0x36, 0x37, 0x38, 0x39, 0x3A, 0x43, 0x44, 0x45, 0x46, 0x47, 0x48, 0x49,
    0x4A, 0x53, 0x54, 0x55, 0x56, 0x57, 0x58, 0x59, 0x5A, 0x63, 0x64, 0x65, 0x66, 0x67, 0x68, 0x69,
    0x6A, 0x73, 0x74, 0x75, 0x76, 0x77, 0x78, 0x79, 0x7A, 0x83, 0x84, 0x85, 0x86, 0x87, 0x88, 0x89,
    0x8A, 0x92, 0x93, 0x94, 0x95, 0x96, 0x97, 0x98, 0x99, 0x9A, 0xA2, 0xA3, 0xA4, 0xA5, 0xA6, 0xA7,
    0xA8, 0xA9, 0xAA, 0xB2, 0xB3, 0xB4, 0xB5, 0xB6, 0xB7, 0xB8, 0xB9, 0xBA, 0xC2, 0xC3, 0xC4, 0xC5,
    0xC6, 0xC7, 0xC8, 0xC9, 0xCA, 0xD2, 0xD3, 0xD4, 0xD5, 0xD6, 0xD7, 0xD8, 0xD9, 0xDA, 0xE1, 0xE2,
    0xE3, 0xE4, 0xE5, 0xE6, 0xE7, 0xE8, 0xE9, 0xEA, 0xF1, 0xF2, 0xF3, 0xF4, 0xF5, 0xF6, 0xF7, 0xF8,
    0xF9, 0xFA,
]
#: Blocks from one restart marker to the next in files written here; most blocks on a side (65,535 samples).
RESTART, MOST_SIDE = 4, 8191


def code_table(counts: list[int], symbols: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Code and length by symbol, by the canonical rule."""
    code, at = 0, 0
    codes, lengths = np.zeros(256, dtype=np.int64), np.zeros(256, dtype=np.int64)
    for length, n in enumerate(counts, start=1):
        for _ in range(n):
            codes[symbols[at]], lengths[symbols[at]] = code, length
            code += 1
            at += 1
        code <<= 1
    return codes, lengths


def peek_table(counts: list[int], symbols: list[int]) -> np.ndarray:
    """Of any 16 bits: length of the leading code times 256 plus its symbol; 0 if there is none."""
    out = np.zeros(1 << 16, dtype=np.int32)
    codes, lengths = code_table(counts, symbols)
    for s in symbols:
        low = int(codes[s]) << (16 - int(lengths[s]))
        out[low : low + (1 << (16 - int(lengths[s])))] = int(lengths[s]) * 256 + s
    return out


_DC, _AC = code_table(DC_COUNTS, DC_SYMBOLS), code_table(AC_COUNTS, AC_SYMBOLS)
_WIDTHS = np.array([int(v).bit_length() for v in range(2048)], dtype=np.int64)


def _scan_bytes(blocks: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entropy-coded bytes (stuffed) of all intervals end to end, and each interval's length.

    blocks: n x 64 coefficients in scan order; first: whether a block starts an interval.
    """
    n = len(blocks)
    value = blocks.astype(np.int64)
    before = np.concatenate([[0], value[:-1, 0]])
    value[:, 0] -= np.where(first, 0, before)
    flat = value.ravel()
    place = np.tile(np.arange(64), n)
    width = _WIDTHS[np.abs(flat)]
    used = np.flatnonzero((flat != 0) | (place == 0))
    w, p = width[used], place[used]
    gap = np.where(p == 0, 0, p - np.concatenate([[0], p[:-1]]) - 1)
    is_dc = p == 0
    symbol = np.where(is_dc, w, ((gap % 16) << 4) | w)
    bits = np.where(flat[used] < 0, flat[used] + (1 << w) - 1, flat[used])
    code = np.where(is_dc, _DC[0][symbol], _AC[0][symbol])
    size = np.where(is_dc, _DC[1][symbol], _AC[1][symbol]) + w
    word = (code << w) | bits
    runs = np.where(is_dc, 0, gap // 16)  # each needs a symbol for 16 zeros first
    ends = np.flatnonzero(np.concatenate([is_dc[1:], [True]]) & (p != 63))
    extra = runs.copy()
    extra[ends] += 1
    if extra.any():
        step = 1 + runs
        step[ends] += 1
        at = np.repeat(np.arange(len(used)), step)
        rank = np.arange(len(at)) - np.repeat(np.cumsum(step) - step, step)
        zeros, own = rank < runs[at], rank == runs[at]
        word = np.where(own, word[at], np.where(zeros, _AC[0][0xF0], _AC[0][0]))
        size = np.where(own, size[at], np.where(zeros, _AC[1][0xF0], _AC[1][0]))
        head = own & is_dc[at]
    else:
        head = is_dc
    total = np.add.reduceat(size, np.flatnonzero(head)[first])
    length = (total + 7) // 8
    start = np.cumsum(length) - length
    interval = np.cumsum(first)[np.cumsum(head) - 1] - 1
    inside = np.cumsum(size) - size
    bit = inside - (np.cumsum(total) - total)[interval] + start[interval] * 8
    out = np.zeros((int(length.sum()) + 15) // 8 + 1, dtype=np.uint64)
    slot, shift = bit >> 6, 64 - (bit & 63) - size
    wide = word.astype(np.uint64)
    high = np.where(shift >= 0, wide << np.maximum(shift, 0).astype(np.uint64), wide >> np.maximum(-shift, 0).astype(np.uint64))
    cuts = np.flatnonzero(np.concatenate([[True], slot[1:] != slot[:-1]]))
    out[slot[cuts]] = np.bitwise_or.reduceat(high, cuts)
    over = np.flatnonzero(shift < 0)
    out[slot[over] + 1] |= wide[over] << (64 + shift[over]).astype(np.uint64)
    packed = out.astype(">u8").view(np.uint8)[: int(length.sum())]
    pad = np.where(total % 8 == 0, 0, (1 << (8 - total % 8)) - 1).astype(np.uint8)
    packed[start + length - 1] |= pad
    stuffed = np.flatnonzero(packed == 0xFF)
    if len(stuffed):
        owner = np.searchsorted(start, stuffed, side="right") - 1
        packed = np.insert(packed, stuffed + 1, 0)
        length = length + np.bincount(owner, minlength=len(length))
    return packed, length


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">HH", marker, len(body) + 2) + body


def grid(n_blocks: int) -> tuple[int, int]:
    """Blocks across and down of the nearly square picture that holds so many blocks."""
    across = max(1, int(np.ceil(np.sqrt(n_blocks))))
    down = -(-n_blocks // across)
    if max(across, down) > MOST_SIDE:
        raise ValueError("a payload of over 4 GB doesn't fit a JPEG")
    return across, down


def write_payloads(payloads: list[bytes]) -> list[bytes]:
    """One grey baseline JPEG for each payload (of a positive multiple of 64 bytes); a comment keeps the block count."""
    shapes = [grid(len(p) // 64) for p in payloads]
    filled = [p + b"\x80" * (64 * a * d - len(p)) for p, (a, d) in zip(payloads, shapes, strict=True)]
    blocks = np.frombuffer(b"".join(filled), dtype=np.uint8).reshape(-1, 64).astype(np.int16) - 128
    counts = np.array([a * d for a, d in shapes])
    order = np.arange(len(blocks)) - np.repeat(np.cumsum(counts) - counts, counts)
    data, lengths = _scan_bytes(blocks, order % RESTART == 0)
    intervals = -(-counts // RESTART)
    starts = np.cumsum(lengths) - lengths
    # restart markers between a picture's intervals, numbered from 0 to 7
    number = np.arange(len(lengths)) - np.repeat(np.cumsum(intervals) - intervals, intervals)
    marked = np.flatnonzero(number > 0)
    at = np.repeat(starts[marked], 2)
    marks = np.empty(2 * len(marked), dtype=np.uint8)
    marks[0::2], marks[1::2] = 0xFF, 0xD0 + (number[marked] - 1) % 8
    data = np.insert(data, at, marks).tobytes()
    ends = np.cumsum(np.add.reduceat(lengths, np.cumsum(intervals) - intervals) + 2 * (intervals - 1))
    head = b"\xff\xd8" + _segment(0xFFE0, b"JFIF\x00\x01\x01\x00\x00\x01\x00\x01\x00\x00") + _segment(0xFFDB, b"\x00" + b"\x01" * 64)
    tables = _segment(0xFFC4, b"\x00" + bytes(DC_COUNTS) + bytes(DC_SYMBOLS)) + _segment(0xFFC4, b"\x10" + bytes(AC_COUNTS) + bytes(AC_SYMBOLS))
    tables += _segment(0xFFDD, struct.pack(">H", RESTART))
    out, begin = [], 0
    for p, (across, down), end in zip(payloads, shapes, ends.tolist(), strict=True):
        frame = _segment(0xFFC0, struct.pack(">BHHB", 8, down * 8, across * 8, 1) + b"\x01\x11\x00")
        note = _segment(0xFFFE, b"blocks=%d" % (len(p) // 64))
        out.append(head + note + frame + tables + _segment(0xFFDA, b"\x01\x01\x00\x00\x3f\x00") + data[begin:end] + b"\xff\xd9")
        begin = end
    return out


@dataclass
class Picture:
    width: int = 0
    height: int = 0
    components: list[tuple[int, int, int, int]] = field(default_factory=list)  # id, across, down, quantiser
    quantisers: dict[int, np.ndarray] = field(default_factory=dict)
    tables: dict[int, np.ndarray] = field(default_factory=dict)  # class * 16 + id -> peek table
    chosen: dict[int, tuple[int, int]] = field(default_factory=dict)  # component -> DC and AC table
    order: list[int] = field(default_factory=list)  # components in the scan
    restart: int = 0
    comment: bytes = b""
    scan: tuple[int, int] = (0, 0)


_PEEKS: dict[bytes, np.ndarray] = {}


def parse(data: bytes) -> Picture:
    """Markers of a baseline JPEG with one scan of all its components."""
    if data[:2] != b"\xff\xd8":
        raise ValueError("no JPEG")
    out, at = Picture(), 2
    while True:
        while data[at] == 0xFF and data[at + 1] == 0xFF:
            at += 1
        if data[at] != 0xFF:
            raise ValueError("a marker is missing")
        marker, size = data[at + 1], int.from_bytes(data[at + 2 : at + 4], "big")
        body = data[at + 4 : at + 2 + size]
        at += 2 + size
        if marker == 0xDB:
            while body:
                wide = 1 + (body[0] >> 4)
                out.quantisers[body[0] & 15] = np.frombuffer(body[1 : 1 + 64 * wide], dtype=">u2" if wide == 2 else np.uint8).astype(np.int64)
                body = body[1 + 64 * wide :]
        elif marker == 0xC4:
            while body:
                n = sum(body[1:17])
                key = body[1 : 17 + n]
                if key not in _PEEKS:
                    if len(_PEEKS) > 64:
                        _PEEKS.clear()
                    _PEEKS[key] = peek_table(list(key[:16]), list(key[16:]))
                out.tables[body[0]] = _PEEKS[key]
                body = body[17 + n :]
        elif marker == 0xC0 or marker == 0xC1:
            bits, out.height, out.width, n = struct.unpack(">BHHB", body[:6])
            if bits != 8:
                raise ValueError("not 8 bits a sample")
            out.components = [(body[6 + 3 * i], body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(n)]
        elif 0xC2 <= marker <= 0xCF:
            raise ValueError("not a baseline JPEG")
        elif marker == 0xDD:
            out.restart = int.from_bytes(body[:2], "big")
        elif marker == 0xFE:
            out.comment = body
        elif marker == 0xDA:
            for i in range(body[0]):
                out.order.append(body[1 + 2 * i])
                out.chosen[body[1 + 2 * i]] = (body[2 + 2 * i] >> 4, 16 + (body[2 + 2 * i] & 15))
            end = data.rfind(b"\xff\xd9")
            out.scan = (at, end if end > at else len(data))
            return out


def decode_scans(files: list[bytes], pictures: list[Picture]) -> list[tuple[np.ndarray, np.ndarray]]:
    """Coefficients (blocks x 64, in scan order and coding order) and each block's component, for every picture."""
    peeks: list[np.ndarray] = []
    known: dict[int, int] = {}

    def place(table: np.ndarray) -> int:
        if id(table) not in known:
            known[id(table)] = len(peeks)
            peeks.append(table)
        return known[id(table)]

    plans: list[np.ndarray] = []  # a picture's unit: component, DC table, AC table of each block
    shares, units, limits = [], [], []
    for pic in pictures:
        by_id = {c[0]: c for c in pic.components}
        single = len(pic.order) == 1
        unit = []
        for c in pic.order:
            dc, ac = (place(pic.tables[t]) for t in pic.chosen[c])
            unit += [(c, dc, ac)] * (1 if single else by_id[c][1] * by_id[c][2])
        most_across, most_down = max(c[1] for c in pic.components), max(c[2] for c in pic.components)
        if single:
            _, a, d, _ = by_id[pic.order[0]]
            wide, high = -(-pic.width * a // (8 * most_across)), -(-pic.height * d // (8 * most_down))
        else:
            wide, high = -(-pic.width // (8 * most_across)), -(-pic.height // (8 * most_down))
        plans.append(np.array(unit, dtype=np.int64))
        units.append(wide * high)
        limits.append(len(unit))
    scans = [f[p.scan[0] : p.scan[1]] for f, p in zip(files, pictures, strict=True)]
    raw = np.frombuffer(b"".join(scans) + b"\0\0", dtype=np.uint8)
    sizes = np.array([len(s) for s in scans])
    begin = np.cumsum(sizes) - sizes
    flag = np.flatnonzero(raw[:-1] == 0xFF)
    after = raw[flag + 1]
    marks = flag[(after >= 0xD0) & (after <= 0xD7)]
    drop = np.zeros(len(raw), dtype=bool)
    drop[flag[after == 0] + 1] = True
    drop[marks] = drop[marks + 1] = True
    shift = np.cumsum(drop) - drop
    clean = np.concatenate([raw[~drop], np.zeros(8, dtype=np.uint8)])
    lane_at, lane_pic, lane_units, lane_first = [], [], [], []
    ends = np.searchsorted(marks, np.concatenate([begin, [len(raw)]]))
    for i, n in enumerate(units):
        own = marks[ends[i] : ends[i + 1]] + 2
        step = pictures[i].restart or n
        count = max(1, -(-n // step)) if n else 0
        if count > len(own) + 1:
            raise ValueError("restart markers are missing")
        starts = np.concatenate([begin[i : i + 1], own[: max(0, count - 1)]])[:count]
        lane_at.append(starts - shift[starts])
        lane_pic.append(np.full(count, i))
        lane_units.append(np.minimum(step, n - step * np.arange(count)))
        lane_first.append(step * np.arange(count))
    per = np.array(limits)
    total = np.array(units) * per
    base = np.cumsum(total) - total
    out = np.zeros((int(total.sum()), 64), dtype=np.int16)
    if not len(out):
        return [(np.zeros((0, 64), dtype=np.int16), np.zeros(0, dtype=np.int64)) for _ in files]
    pic = np.concatenate(lane_pic)
    bit = np.concatenate(lane_at).astype(np.int64) * 8
    block = base[pic] + np.concatenate(lane_first) * per[pic]
    last = block + np.concatenate(lane_units) * per[pic]
    table = np.concatenate(peeks)
    plan_at = np.concatenate([[0], np.cumsum([len(p) for p in plans])[:-1]])
    plan = np.concatenate(plans)
    slots = int(max(len(p) for p in plans))
    names = sorted({int(c) for c in plan[:, 0]})
    lookup = np.searchsorted(names, plan[:, 0])
    previous = np.zeros((len(pic), len(names)), dtype=np.int64)
    turn = np.zeros(len(pic), dtype=np.int64)
    k = np.zeros(len(pic), dtype=np.int64)
    flat = out.reshape(-1)
    lane = np.arange(len(pic))
    b0 = clean.astype(np.uint32)
    window = (b0[:-4] << 24) | (b0[1:-3] << 16) | (b0[2:-2] << 8) | b0[3:-1]  # 32 bits from every byte on
    window = window.astype(np.uint64) << np.uint64(8) | b0[4:].astype(np.uint64)  # 40
    window = window.astype(np.int64)
    limit = len(window) - 1
    lane = lane[block < last]
    if slots == 1 and len(plan) and (plan[:, 1:] == plan[0, 1:]).all():
        only_dc, only_ac = int(plan[0, 1]) << 16, int(plan[0, 2]) << 16
    else:
        only_dc = only_ac = -1
    pic, bit, block, last, turn, k, previous = (x[lane] for x in (pic, bit, block, last, turn, k, previous))
    while len(bit):
        at = bit >> 3
        if int(at.max()) > limit:
            raise ValueError("the scan ends early")
        bits40 = window[at] << (bit & 7)
        head = (bits40 >> 24) & 0xFFFF
        is_dc = k == 0
        if only_dc >= 0:
            base_at = np.where(is_dc, only_dc, only_ac)
        else:
            where = plan_at[pic] + turn
            base_at = np.where(is_dc, plan[where, 1], plan[where, 2]) << 16
        found = table[base_at + head]
        if not found.all():
            raise ValueError("no such code")
        length, symbol = found >> 8, found & 255
        size = symbol & 15
        run = np.where(is_dc, 0, symbol >> 4)
        # 40 bits less the shift of up to 7 hold a code of 16 and 11 more at least
        value = (bits40 >> (40 - length - size)) & ((1 << size) - 1)
        value = np.where((size > 0) & (value < (1 << np.maximum(size - 1, 0))), value - (1 << size) + 1, value)
        bit = bit + length + size
        k = k + run
        if is_dc.any():
            rows = np.flatnonzero(is_dc)
            if only_dc >= 0:
                previous[rows, 0] += value[rows]
                flat[block[rows] * 64] = previous[rows, 0]
            else:
                comp = lookup[(plan_at[pic] + turn)[rows]]
                previous[rows, comp] += value[rows]
                flat[block[rows] * 64] = previous[rows, comp]
        put = np.flatnonzero(~is_dc & (size > 0))
        flat[block[put] * 64 + np.minimum(k[put], 63)] = value[put]
        k = k + 1
        ended = (k > 63) | (~is_dc & (symbol == 0))
        if ended.any():
            done = np.flatnonzero(ended)
            k[done] = 0
            block[done] += 1
            turn[done] = (turn[done] + 1) % per[pic[done]]
            if (block >= last).any():
                live = np.flatnonzero(block < last)
                pic, bit, block, last, turn, k, previous = (x[live] for x in (pic, bit, block, last, turn, k, previous))
    return [(out[base[i] : base[i] + total[i]], np.tile(plans[i][:, 0], units[i])) for i in range(len(files))]


def luminance_thumbnail(pic: Picture, blocks: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """One sample for each luminance block, from its DC coefficient alone: its mean, held to 0 to 255."""
    c = pic.order[0]
    _, a, d, q = next(x for x in pic.components if x[0] == c)
    step = int(pic.quantisers[q][0])
    dc = blocks[owner == c, 0].astype(np.int64) * step
    if len(pic.order) == 1:
        most_across, most_down = max(x[1] for x in pic.components), max(x[2] for x in pic.components)
        wide = -(-pic.width * a // (8 * most_across))
        image = dc.reshape(-1, wide)
    else:
        most_across = max(x[1] for x in pic.components)
        wide = -(-pic.width // (8 * most_across))
        image = dc.reshape(-1, wide, d, a).transpose(0, 2, 1, 3).reshape(-1, wide * a)
    return np.clip(np.floor_divide(image + 4, 8) + 128, 0, 255).astype(np.uint8)


def average_hash(image: np.ndarray) -> str:
    """64 bits: whether each of 8 x 8 parts is lighter than the mean of all parts."""
    rows = np.linspace(0, image.shape[0], 9).astype(int)
    cols = np.linspace(0, image.shape[1], 9).astype(int)
    sums = np.zeros((image.shape[0] + 1, image.shape[1] + 1), dtype=np.int64)
    sums[1:, 1:] = image.astype(np.int64).cumsum(0).cumsum(1)
    r0, c0 = np.minimum(rows[:-1], image.shape[0] - 1), np.minimum(cols[:-1], image.shape[1] - 1)
    r1, c1 = np.maximum(rows[1:], r0 + 1), np.maximum(cols[1:], c0 + 1)
    part = sums[np.ix_(r1, c1)] - sums[np.ix_(r0, c1)] - sums[np.ix_(r1, c0)] + sums[np.ix_(r0, c0)]
    mean = part / np.outer(r1 - r0, c1 - c0)
    return f"{int.from_bytes(np.packbits(mean.ravel() > mean.mean()).tobytes(), 'big'):016x}"


def payload_of(pic: Picture, blocks: np.ndarray) -> bytes:
    """The payload of a file written here."""
    n = int(pic.comment.removeprefix(b"blocks="))
    return (blocks[:n] + 128).astype(np.uint8).tobytes()


def padded(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return len(raw), raw + b"\0" * (-len(raw) % 64 or (0 if raw else 64))


def store_documents(docs: DataFrame, batch_bytes: int = 1 << 21, keep_media: bool = True) -> DataFrame:
    """Every whole text as a JPEG, with the contract's digests, dimensions, and the media itself if kept.

    A null or empty text is one block of zeros; equal texts give equal rows but for doc_id; an empty table gives no
    rows; other columns are ignored.  Texts go through in batches of `batch_bytes`, a longer one alone.
    """

    def block(ids: list, payloads: list) -> pa.RecordBatch:
        media = write_payloads([p for _, p in payloads])
        pictures = [parse(m) for m in media]
        rows = []
        for (n, _), m, pic, (blocks, owner) in zip(payloads, media, pictures, decode_scans(media, pictures), strict=True):
            back = payload_of(pic, blocks)
            thumb = luminance_thumbnail(pic, blocks, owner)
            feature = f"{pic.width}x{pic.height}:{average_hash(thumb)}:{hashlib.md5(thumb.tobytes()).hexdigest()}"
            rows.append((n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-64:]), len(m), hashlib.sha256(m).hexdigest(), feature, pic.width, pic.height, m if keep_media else None))
        types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int32(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64())] + [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], COLUMNS)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, payloads, size = [], [], 0
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                n, payload = padded(text.as_py())
                if payloads and size + len(payload) > batch_bytes:
                    yield block(ids, payloads)
                    ids, payloads, size = [], [], 0
                ids.append(doc_id)
                payloads.append((n, payload))
                size += len(payload)
        if payloads:
            yield block(ids, payloads)

    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return slim.mapInArrow(run, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, width int, height int, media binary")


COLUMNS = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "width", "height", "media"]


def op6_jpeg_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return store_documents(read_documents(spark, sf_dir), keep_media=False).drop("media")
