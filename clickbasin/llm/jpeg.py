"""Baseline JPEG in numpy: parsing, Huffman decoding, DC-only luminance thumbnails, and a coefficient writer.

Reading: ``decode`` handles any baseline (SOF0) stream of one to four components with sampling
factors, restart intervals and byte stuffing, and yields quantised coefficients. ``thumbnail`` keeps
the DC term of each luminance block only, which is the block's mean.

Writing: ``write_gray`` stores given quantised coefficients of a grey image losslessly, since Huffman
coding is exact; a restart marker ends each group of three blocks. ``lanes`` decodes many such groups
at once: all groups of all images of a batch advance one symbol a step.
"""

from __future__ import annotations

import functools
import struct

import numpy as np

#: The zigzag order of the format.
ZIGZAG = np.array([
    0, 1, 8, 16, 9, 2, 3, 10, 17, 24, 32, 25, 18, 11, 4, 5, 12, 19, 26, 33, 40, 48, 41, 34, 27, 20, 13, 6, 7, 14, 21, 28,
    35, 42, 49, 56, 57, 50, 43, 36, 29, 22, 15, 23, 30, 37, 44, 51, 58, 59, 52, 45, 38, 31, 39, 46, 53, 60, 61, 54, 47, 55, 62, 63,
])

#: Code lengths of our own tables: DC size classes, and AC symbols (no zero run, then sizes), shortest first.
DC_LENGTHS = {s: 4 for s in range(12)}
AC_LENGTHS = {7: 1, 6: 2, 8: 3, 9: 4, 5: 5, 4: 6, 3: 7, 2: 8, 1: 9, 0xF0: 10, 0x00: 11}
GROUP = 3


class BadImage(ValueError):
    """The bytes are not a baseline JPEG that can be read whole."""


def canonical(lengths: dict[int, int]) -> dict[int, tuple[int, int]]:
    """symbol -> (code, length), codes in order of length as the format prescribes."""
    code = last = 0
    out = {}
    for symbol, n in sorted(lengths.items(), key=lambda kv: kv[1]):
        code <<= n - last
        out[symbol], last = (code, n), n
        code += 1
    return out


def lookup(codes: dict[int, tuple[int, int]]) -> tuple[np.ndarray, np.ndarray]:
    """Symbol and code length for every 16-bit window; length 0 where no code fits."""
    return _lookup(tuple(codes.items()))


@functools.lru_cache(16)
def _lookup(codes: tuple) -> tuple[np.ndarray, np.ndarray]:
    symbol, length = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64)
    for s, (code, n) in codes:
        symbol[code << (16 - n) : (code + 1) << (16 - n)] = s
        length[code << (16 - n) : (code + 1) << (16 - n)] = n
    return symbol, length


def _table_bytes(kind: int, lengths: dict[int, int]) -> bytes:
    order = sorted(lengths.items(), key=lambda kv: kv[1])
    counts = [sum(n == k for _, n in order) for k in range(1, 17)]
    return bytes([kind, *counts, *(s for s, _ in order)])


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


_DC, _AC = canonical(DC_LENGTHS), canonical(AC_LENGTHS)
_DHT = _segment(0xC4, _table_bytes(0x00, DC_LENGTHS) + _table_bytes(0x10, AC_LENGTHS))
_DQT = _segment(0xDB, b"\x00" + b"\x01" * 64)


def header(columns: int, rows: int, comment: bytes) -> bytes:
    """Everything before the scan's data, for ``columns`` x ``rows`` blocks."""
    frame = struct.pack(">BHHB", 8, rows * 8, columns * 8, 1) + bytes([1, 0x11, 0])
    return b"\xff\xd8" + _segment(0xFE, comment) + _DQT + _segment(0xC0, frame) + _DHT + _segment(0xDD, struct.pack(">H", GROUP)) + _segment(0xDA, bytes([1, 1, 0x00, 0, 63, 0]))


@functools.cache
def _write_tables() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word and width of every coefficient from -511 to 511 (at value + 511), as DC difference and as AC value."""
    out = []
    for codes in (_DC, _AC):
        word, width = np.zeros(1023, np.int64), np.zeros(1023, np.int64)
        for v in range(-511, 512):
            size = abs(v).bit_length()
            code, n = codes.get(size if size or codes is _DC else 0xF0, (0, 0))
            word[v + 511], width[v + 511] = (code << size) | (v if v >= 0 else v + (1 << size) - 1), n + size
        out += [word, width]
    return tuple(out)


@functools.cache
def _read_tables() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Value and bits used for every 16-bit window, for DC differences and AC values of our own tables: 13 bits at most."""
    out = []
    window = np.arange(1 << 16, dtype=np.int64)
    for codes in (_DC, _AC):
        size, n = lookup(codes)
        size = np.where(size > 9, 0, size)
        bits = (window >> np.maximum(16 - n - size, 0)) & ((1 << size) - 1)
        value = np.where((size > 0) & (bits < (1 << np.maximum(size - 1, 0))), bits - (1 << size) + 1, bits)
        out += [value.astype(np.int32), (n + size).astype(np.int32)]
    return tuple(out)


def pack_groups(blocks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entropy-coded groups of three blocks (n, 192) of coefficients, none zero but DC: bytes and group lengths, unstuffed.

    Four codes, of 13 bits at most each, make one word; words go to the eight bytes they touch.
    """
    dc_word, dc_width, ac_word, ac_width = _write_tables()
    v = blocks.astype(np.int32) + 511
    v[:, 64::64] = blocks[:, 64::64].astype(np.int32) - blocks[:, :-64:64] + 511
    word, width = ac_word[v], ac_width[v]
    word[:, ::64], width[:, ::64] = dc_word[v[:, ::64]], dc_width[v[:, ::64]]
    for _ in range(2):
        word = (word[:, ::2] << width[:, 1::2]) | word[:, 1::2]
        width = width[:, ::2] + width[:, 1::2]
    ends = np.cumsum(width, axis=1)
    bits = ends[:, -1]
    nbytes = (bits + 7) // 8
    base = np.concatenate([[0], np.cumsum(nbytes)])
    start = (ends - width) + base[:-1, None] * 8
    total = int(base[-1])
    window = (word << (64 - (start & 7) - width)).view(np.uint64).ravel()
    at = (start >> 3).ravel()
    out = np.zeros(total + 8, np.float64)
    for k in range(8):
        part = ((window >> np.uint64(56 - 8 * k)) & np.uint64(0xFF)).astype(np.float64)
        out += np.bincount(at + k, weights=part, minlength=total + 8)
    data = out[:total].astype(np.uint8)
    data[base[1:] - 1] |= ((1 << (nbytes * 8 - bits)) - 1).astype(np.uint8)
    return data, nbytes


def scan_bytes(data: np.ndarray, lengths: np.ndarray) -> bytes:
    """Groups with stuffing and restart markers between them, then the end marker."""
    ends = np.cumsum(lengths)
    ff = np.flatnonzero(data == 0xFF)
    marks = ends[:-1]
    spots = np.concatenate([ff + 1, np.repeat(marks, 2)])
    rst = 0xD0 + (np.arange(len(marks)) & 7)
    filler = np.concatenate([np.zeros(len(ff), np.uint8), np.stack([np.full(len(marks), 0xFF), rst], 1).ravel().astype(np.uint8)])
    order = np.argsort(spots, kind="stable")
    return np.insert(data, spots[order], filler[order]).tobytes() + b"\xff\xd9"


def write_gray(groups: np.ndarray, comment: bytes = b"") -> bytes:
    """A grey baseline JPEG, three blocks wide if it fits, holding ``groups`` (n, 192) in scan order."""
    n = len(groups)
    rows = min(n, 8191)
    wide = -(-n // rows)
    fill = np.ones((rows * wide - n, 192), np.int64)
    data, lengths = pack_groups(np.concatenate([groups, fill]) if len(fill) else groups)
    return header(GROUP * wide, rows, comment) + scan_bytes(data, lengths)


def parse(data: bytes) -> dict:
    """Markers of a baseline stream: size, components, tables, restart interval, comment, and where the scan's data lies."""
    if data[:2] != b"\xff\xd8":
        raise BadImage("no start marker")
    at, out = 2, {"quant": {}, "huff": {}, "restart": 0, "comment": b"", "components": None}
    while at + 4 <= len(data):
        if data[at] != 0xFF:
            raise BadImage("a marker is missing")
        marker = data[at + 1]
        if marker == 0xFF:
            at += 1
            continue
        if marker == 0xD9:
            break
        size = struct.unpack(">H", data[at + 2 : at + 4])[0]
        body = data[at + 4 : at + 2 + size]
        if len(body) != size - 2:
            raise BadImage("a segment is cut off")
        if marker == 0xC0:
            bits, out["height"], out["width"], n = struct.unpack(">BHHB", body[:6])
            if bits != 8 or not 1 <= n <= 4 or not out["width"] or not out["height"]:
                raise BadImage("not an 8-bit image")
            out["components"] = [{"id": c, "h": s >> 4, "v": s & 15, "tq": q} for c, s, q in (body[6 + 3 * i : 9 + 3 * i] for i in range(n))]
        elif 0xC1 <= marker <= 0xCF and marker not in (0xC4, 0xC8, 0xCC):
            raise BadImage("not baseline")
        elif marker == 0xC4:
            while body:
                kind, counts = body[0], body[1:17]
                symbols, k, lengths = body[17 : 17 + sum(counts)], 0, {}
                for n, c in enumerate(counts, 1):
                    for s in symbols[k : k + c]:
                        lengths[s] = n
                    k += c
                out["huff"][kind], body = lookup(canonical(lengths)), body[17 + sum(counts) :]
        elif marker == 0xDB:
            while body:
                wide = body[0] >> 4
                step = 128 if wide else 64
                out["quant"][body[0] & 15] = np.frombuffer(body[1 : 1 + step], ">u2" if wide else "u1").astype(np.int64)
                body = body[1 + step :]
        elif marker == 0xDD:
            out["restart"] = struct.unpack(">H", body)[0]
        elif marker == 0xFE:
            out["comment"] = body
        elif marker == 0xDA:
            if not out["components"]:
                raise BadImage("a scan comes before its frame")
            picks = {body[1 + 2 * i]: body[2 + 2 * i] for i in range(body[0])}
            for c in out["components"]:
                c["dc"], c["ac"] = picks.get(c["id"], 0) >> 4, picks.get(c["id"], 0) & 15
            return out | {"scan": at + 2 + size}
        at += 2 + size
    raise BadImage("no scan")


def entropy_groups(data: bytes, start: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Unstuffed bytes of the scan, where its restart groups begin in them, and where the scan ends."""
    d = np.frombuffer(data, np.uint8)[start:]
    ff = np.flatnonzero(d[:-1] == 0xFF)
    nxt = d[ff + 1]
    stop = ff[(nxt != 0) & ((nxt < 0xD0) | (nxt > 0xD7))]
    if not len(stop):
        raise BadImage("the scan does not end")
    end = int(stop[0])
    ff, nxt = ff[ff < end], nxt[ff < end]
    keep = np.ones(end, bool)
    keep[ff[nxt == 0] + 1] = False
    marks = ff[nxt != 0]
    keep[marks] = False
    keep[marks + 1] = False
    place = np.concatenate([[0], np.cumsum(keep)])
    return d[:end][keep], np.concatenate([[0], place[marks]]).astype(np.int64), start + end


class _Bits:
    def __init__(self, data: bytes):
        self.value, self.left = int.from_bytes(data, "big"), len(data) * 8

    def window(self) -> int:
        return (self.value >> (self.left - 16)) & 0xFFFF if self.left >= 16 else ((self.value << (16 - self.left)) | ((1 << (16 - self.left)) - 1)) & 0xFFFF

    def take(self, n: int) -> int:
        if n > self.left:
            raise BadImage("the scan is cut off")
        self.left -= n
        out = self.value >> self.left
        self.value &= (1 << self.left) - 1
        return out


def _signed(bits: int, size: int) -> int:
    return bits if not size or bits >> (size - 1) else bits - (1 << size) + 1


def decode(data: bytes) -> dict:
    """``parse`` with each component's quantised coefficients: (block rows, block columns, 64) in zigzag order."""
    head = parse(data)
    raw, starts, _ = entropy_groups(data, head["scan"])
    hmax, vmax = max(c["h"] for c in head["components"]), max(c["v"] for c in head["components"])
    single = len(head["components"]) == 1
    across, down = -(-head["width"] // (8 * (1 if single else hmax))), -(-head["height"] // (8 * (1 if single else vmax)))
    for c in head["components"]:
        c["coef"] = np.zeros((down * (1 if single else c["v"]), across * (1 if single else c["h"]), 64), np.int64)
    total, step = across * down, head["restart"] or across * down
    ends = np.append(starts[1:], len(raw))
    for g, first in enumerate(range(0, total, step)):
        if g >= len(starts):
            raise BadImage("restart groups are missing")
        bits, before = _Bits(raw[starts[g] : ends[g]].tobytes()), [0] * len(head["components"])
        for unit in range(first, min(first + step, total)):
            my, mx = divmod(unit, across)
            for i, c in enumerate(head["components"]):
                h, v = (1, 1) if single else (c["h"], c["v"])
                for by in range(v):
                    for bx in range(h):
                        before[i] = _block(bits, head["huff"], c, c["coef"][my * v + by, mx * h + bx], before[i])
    return head


def _block(bits: _Bits, huff: dict, c: dict, out: np.ndarray, before: int) -> int:
    def symbol(kind: int) -> int:
        try:
            symbols, lengths = huff[kind]
        except KeyError:
            raise BadImage("a table is missing") from None
        w = bits.window()
        if not lengths[w]:
            raise BadImage("no such code")
        bits.take(int(lengths[w]))
        return int(symbols[w])

    size = symbol(c["dc"])
    out[0] = before + _signed(bits.take(size), size)
    k = 1
    while k < 64:
        s = symbol(0x10 | c["ac"])
        run, size = s >> 4, s & 15
        if not size and run != 15:
            break
        k += run
        if size:
            if k > 63:
                raise BadImage("a block is too long")
            out[k] = _signed(bits.take(size), size)
        k += 1
    return int(out[0])


def lanes(raw: np.ndarray, starts: np.ndarray, symbols: int = 192) -> np.ndarray:
    """Coefficients (groups, 192) of groups written by ``write_gray``: every group advances one symbol a step."""
    dc_value, dc_bits, ac_value, ac_bits = _read_tables()
    padded = np.concatenate([raw, np.full(8, 0xFF, np.uint8)]).astype(np.int32)
    words = (padded[:-2] << 16) | (padded[1:-1] << 8) | padded[2:]
    at = starts.astype(np.int64) * 8
    out = np.empty((symbols, len(starts)), np.int32)
    for k in range(symbols):
        value, bits = (dc_value, dc_bits) if k % 64 == 0 else (ac_value, ac_bits)
        w = (words[at >> 3] >> (8 - (at & 7))) & 0xFFFF
        out[k] = value[w]
        at += bits[w]
    out[::64] = np.cumsum(out[::64], axis=0)
    return np.ascontiguousarray(out.T)


def thumbnail(dc: np.ndarray, step: int = 1) -> np.ndarray:
    """Luminance means of blocks from their quantised DC terms and the DC quantiser."""
    return np.clip(np.rint(dc * step / 8.0 + 128), 0, 255).astype(np.uint8)


def thumb_hash(thumb: np.ndarray) -> str:
    """64 bits: is each cell of the thumbnail, averaged to 8 x 8, above the mean? In hex."""
    rows = np.minimum(np.arange(8) * thumb.shape[0] // 8, thumb.shape[0] - 1)
    cols = np.minimum(np.arange(8) * thumb.shape[1] // 8, thumb.shape[1] - 1)
    t = thumb.astype(np.int64)
    sums = np.add.reduceat(np.add.reduceat(t, rows, axis=0), cols, axis=1)
    hr = np.maximum(np.diff(np.append(rows, t.shape[0])), 1)
    hc = np.maximum(np.diff(np.append(cols, t.shape[1])), 1)
    mean = sums // (hr[:, None] * hc[None, :])
    bits = (mean > mean.mean()).ravel()
    return np.packbits(bits).tobytes().hex()
