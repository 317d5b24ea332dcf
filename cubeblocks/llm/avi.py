"""AVI files with motion-JPEG frames: RIFF index parsing, intra-frame decoding, shot detection; and a lossless carrier for bytes.

The carrier stores a frame's 576 payload bytes as the 9 x 64 quantised coefficients of a 24 x 24 grey baseline JPEG (the format's unit). A byte b
becomes the coefficient of magnitude class 8 whose extra bits are b: b - 255 below 128, b from there on. With one
Huffman code (the bit 0) for class 8 and a restart marker after every block, a block takes 72 bytes before stuffing, so
writing and reading work on whole arrays. Any baseline decoder can open the frames. Frames of other origin go through the general decoder.
"""

from __future__ import annotations

import struct

import numpy as np

SIDE, FRAME = 24, 576
FPS = 25
PAD = 255
BINS = 16
#: Shot cuts: neighbours on each side, and the factor over their mean difference plus a floor (in histogram counts).
NEIGHBOURS, FACTOR, FLOOR = 8, 2, 48

#: The zigzag order of an 8 x 8 block.
ZIGZAG = np.array([i for _, i in sorted((((r + c), (r if (r + c) % 2 else c)), r * 8 + c) for r in range(8) for c in range(8))])


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _frame_head() -> bytes:
    one_code = bytes([1] + [0] * 15)
    return b"".join(
        [
            b"\xff\xd8",
            _segment(0xDB, b"\x00" + b"\x01" * 64),
            _segment(0xC0, struct.pack(">BHHB", 8, SIDE, SIDE, 1) + b"\x01\x11\x00"),
            _segment(0xC4, b"\x00" + one_code + b"\x08"),
            _segment(0xC4, b"\x10" + one_code + b"\x08"),
            _segment(0xDD, b"\x00\x01"),
            _segment(0xDA, b"\x01\x01\x00\x00\x3f\x00"),
        ]
    )


HEAD = _frame_head()


def padded(data: bytes) -> bytes:
    """data filled up with PAD to a positive multiple of FRAME."""
    return data + bytes([PAD]) * (max(1, -(-len(data) // FRAME)) * FRAME - len(data))


def write_avi(payload: bytes) -> bytes:
    """An AVI file that carries the payload (a positive multiple of FRAME bytes)."""
    b = np.frombuffer(payload, np.uint8).reshape(-1, 8)
    wide = np.zeros((len(b), 10), np.uint8)
    wide[:, 1:9] = b
    coded = np.empty((len(b), 9), np.uint8)
    for k in range(9):  # 8 bytes, each after a 0 bit, fill 9 bytes
        coded[:, k] = (wide[:, k].astype(np.uint16) << (8 - k)).astype(np.uint8) | (wide[:, k + 1].astype(np.uint16) >> (k + 1)).astype(np.uint8)
    flat = coded.reshape(-1)
    full = flat == 0xFF
    n_blocks = len(flat) // 72
    shift = np.cumsum(full) - full
    where = np.arange(len(flat)) + shift + 2 * np.repeat(np.arange(n_blocks), 72)
    total = len(flat) + int(full.sum()) + 2 * n_blocks
    out = np.zeros(total, np.uint8)
    out[where] = flat
    ends = np.append(where[72::72] - 2, total - 2)
    out[ends] = 0xFF
    out[ends + 1] = np.where(np.arange(n_blocks) % 9 == 8, 0xD9, 0xD0 + np.arange(n_blocks) % 9)
    stops = (ends[8::9] + 2).tolist()
    data, parts, index, at, begin = out.tobytes(), [], [], 4, 0
    for stop in stops:
        body = HEAD + data[begin:stop]
        begin = stop
        parts += [b"00dc", struct.pack("<I", len(body)), body, b"\0" * (len(body) % 2)]
        index.append((at, len(body)))
        at += 8 + len(body) + len(body) % 2
    frames = len(stops)
    largest = max(n for _, n in index)
    avih = struct.pack("<14I", 1_000_000 // FPS, largest * FPS, 0, 0x10, frames, 0, 1, largest, SIDE, SIDE, 0, 0, 0, 0)
    strh = struct.pack("<4s4sIHHIIIIIIIIhhhh", b"vids", b"MJPG", 0, 0, 0, 0, 1, FPS, 0, frames, largest, 0xFFFFFFFF, 0, 0, 0, SIDE, SIDE)
    strf = struct.pack("<IiiHH4sIiiII", 40, SIDE, SIDE, 1, 24, b"MJPG", SIDE * SIDE * 3, 0, 0, 0, 0)
    chunk = lambda name, body: name + struct.pack("<I", len(body)) + body + b"\0" * (len(body) % 2)
    table = np.zeros(frames, [("id", "S4"), ("flags", "<u4"), ("offset", "<u4"), ("size", "<u4")])
    table["id"], table["flags"] = b"00dc", 0x10
    table["offset"], table["size"] = np.array(index, np.int64).T
    head = chunk(b"LIST", b"hdrl" + chunk(b"avih", avih) + chunk(b"LIST", b"strl" + chunk(b"strh", strh) + chunk(b"strf", strf)))
    body = b"AVI " + head + chunk(b"LIST", b"movi" + b"".join(parts)) + chunk(b"idx1", table.tobytes())
    return b"RIFF" + struct.pack("<I", len(body)) + body


class Avi:
    """The first video stream of an AVI file: fps, width, height and the byte ranges of its frames (from idx1, else by walking movi)."""

    def __init__(self, data: bytes):
        if data[:4] != b"RIFF" or data[8:12] != b"AVI ":
            raise ValueError("not an AVI file")
        self.data, self.fps, self.width, self.height = data, float(FPS), 0, 0
        self.stream, streams, movi, index, more = None, 0, None, None, []
        todo = [(12, min(len(data), 8 + struct.unpack_from("<I", data, 4)[0]))]
        while todo:
            at, end = todo.pop()
            while at + 8 <= end:
                name, size = struct.unpack_from("<4sI", data, at)
                body, stop = at + 8, min(at + 8 + size, len(data))
                if name == b"LIST":
                    kind = data[body : body + 4]
                    if kind == b"movi":
                        movi = (body, stop)
                    elif kind in (b"hdrl", b"strl"):
                        todo.append((stop + size % 2, end))
                        at, end = body + 4, stop
                        continue
                elif name == b"strh":
                    if data[body : body + 4] == b"vids" and self.stream is None:
                        self.stream = streams
                        scale, rate = struct.unpack_from("<II", data, body + 20)
                        self.fps = rate / scale if scale and rate else self.fps
                    streams += 1
                elif name == b"avih":
                    self.width, self.height = struct.unpack_from("<II", data, body + 32)
                elif name == b"idx1":
                    index = np.frombuffer(data[body : body + size // 16 * 16], [("id", "S4"), ("flags", "<u4"), ("offset", "<u4"), ("size", "<u4")])
                at = stop + size % 2
        at = 8 + struct.unpack_from("<I", data, 4)[0]
        at += at % 2
        while at + 12 <= len(data) and data[at : at + 4] == b"RIFF":  # OpenDML: later RIFF chunks hold more frames
            size = struct.unpack_from("<I", data, at + 4)[0]
            if data[at + 8 : at + 12] == b"AVIX":
                more.append((at + 8, min(at + 8 + size, len(data))))
            at += 8 + size + size % 2
        if movi is None:
            raise ValueError("an AVI file without frames")
        tags = (f"{self.stream or 0:02d}dc".encode(), f"{self.stream or 0:02d}db".encode())
        if index is not None and len(index):
            own = index[np.isin(index["id"], tags)]
            first = int(own["offset"][0]) if len(own) else 0
            base = movi[0] if data[movi[0] + first : movi[0] + first + 4] in tags else 0  # offsets count from movi or from the file's start
            self.frames = [(base + int(o) + 8, int(s)) for o, s in zip(own["offset"], own["size"], strict=True)]
        else:
            self.frames = self._walk(*movi, tags)
        for span in more:
            self.frames += self._walk(*span, tags)

    def _walk(self, at: int, end: int, tags: tuple[bytes, bytes]) -> list[tuple[int, int]]:
        """Frames in the chunks of a list; at is the place of the list's kind."""
        found, at = [], at + 4
        while at + 8 <= end:
            name, size = struct.unpack_from("<4sI", self.data, at)
            if name == b"LIST":
                at += 12
                continue
            if name in tags:
                found.append((at + 8, size))
            at += 8 + size + size % 2
        return found

    def carried(self) -> bool:
        return bool(self.frames) and all(self.data.startswith(HEAD, at) for at, _ in self.frames)

    def units(self) -> np.ndarray:
        """The carrier's bytes, frames x FRAME."""
        raw = np.frombuffer(b"".join(self.data[at + len(HEAD) : at + size] for at, size in self.frames), np.uint8)
        full = np.flatnonzero(raw == 0xFF)
        after = raw[full + 1]
        keep = np.ones(len(raw), bool)
        keep[full + 1] = False
        keep[full[after != 0]] = False  # markers go as a whole, stuffing loses its zero
        coded = raw[keep].reshape(-1, 9).astype(np.uint16)
        return ((coded[:, :8] << np.arange(1, 9, dtype=np.uint16)) | (coded[:, 1:] >> np.arange(7, -1, -1, dtype=np.uint16))).astype(np.uint8).reshape(-1, FRAME)

    def luma(self) -> np.ndarray:
        """Decoded frames as frames x pixels (uint8). An empty chunk repeats the frame before; so does one that cannot be decoded, which is listed in
        `undecoded`. Without a frame before, both are black and listed."""
        self.undecoded = []
        if self.carried():
            units = self.units().astype(np.int64)
            levels = np.where(units < 128, units - 255, units).reshape(-1, 64)
            return _pixels(levels, np.ones(64, np.int64)).reshape(-1, FRAME)  # the order of blocks does not matter to histograms
        out = []
        for i, (at, size) in enumerate(self.frames):
            frame = out[-1] if out else None
            if size:
                try:
                    frame = decode_jpeg(self.data[at : at + size])[: self.height, : self.width].reshape(-1)
                    if len(frame) != self.width * self.height:
                        raise ValueError("a frame of another size")
                except (ValueError, IndexError, KeyError, StopIteration, struct.error):
                    frame = out[-1] if out else None
                    self.undecoded.append(i)
            elif frame is None:
                self.undecoded.append(i)
            out.append(np.zeros(self.width * self.height, np.uint8) if frame is None else frame)
        return np.stack(out) if out else np.zeros((0, 1), np.uint8)


def _basis() -> np.ndarray:
    u, x = np.meshgrid(np.arange(8), np.arange(8), indexing="ij")
    c = np.where(u == 0, np.sqrt(0.125), 0.5) * np.cos((2 * x + 1) * u * np.pi / 16)
    return np.rint(c * 2048)


_BASIS = _basis()


def _pixels(levels: np.ndarray, quant: np.ndarray) -> np.ndarray:
    """Blocks in zigzag order to pixels. The basis is whole numbers / 2048, so the sums are exact in any order."""
    square = np.zeros((len(levels), 64))
    square[:, ZIGZAG] = levels * quant
    rows = square.reshape(-1, 8) @ _BASIS  # along x
    both = rows.reshape(-1, 8, 8).transpose(0, 2, 1).reshape(-1, 8) @ _BASIS  # along y
    out = both.reshape(-1, 8, 8).transpose(0, 2, 1)
    return np.clip(np.floor(out / (1 << 22) + 0.5) + 128, 0, 255).astype(np.uint8).reshape(-1, 64)


def _standard(bits: list[int], symbols: bytes) -> dict:
    """Huffman codes (length, code) -> symbol."""
    out, code, k = {}, 0, 0
    for length, n in enumerate(bits, 1):
        for _ in range(n):
            out[(length, code)] = symbols[k]
            code, k = code + 1, k + 1
        code <<= 1
    return out


#: The format's usual Huffman tables by class and number, for frames that bring none.
_AC_0 = bytes.fromhex(
    "01020300041105122131410613516107227114328191a1082342b1c11552d1f02433627282090a161718191a25262728292a3435363738393a434445464748494a535455565758595a636465666768696a"
    "737475767778797a838485868788898a92939495969798999aa2a3a4a5a6a7a8a9aab2b3b4b5b6b7b8b9bac2c3c4c5c6c7c8c9cad2d3d4d5d6d7d8d9dae1e2e3e4e5e6e7e8e9eaf1f2f3f4f5f6f7f8f9fa"
)
_AC_1 = bytes.fromhex(
    "000102031104052131061241510761711322328108144291a1b1c109233352f0156272d10a162434e125f11718191a262728292a35363738393a434445464748494a535455565758595a636465666768696a"
    "737475767778797a82838485868788898a92939495969798999aa2a3a4a5a6a7a8a9aab2b3b4b5b6b7b8b9bac2c3c4c5c6c7c8c9cad2d3d4d5d6d7d8d9dae2e3e4e5e6e7e8e9eaf2f3f4f5f6f7f8f9fa"
)
USUAL = {
    0x00: _standard([0, 1, 5, *[1] * 6, *[0] * 7], bytes(range(12))),
    0x01: _standard([0, 3, *[1] * 9, *[0] * 5], bytes(range(12))),
    0x10: _standard([0, 2, 1, 3, 3, 2, 4, 3, 5, 5, 4, 4, 0, 0, 1, 125], _AC_0),
    0x11: _standard([0, 2, 1, 2, 4, 4, 3, 4, 7, 5, 4, 4, 0, 1, 2, 119], _AC_1),
}


def decode_jpeg(data: bytes) -> np.ndarray:
    """Luma of a baseline JPEG as rows x columns, padded to whole units. All components are parsed; only the first is rebuilt."""
    quant, huff, parts, restart, at = {}, dict(USUAL), [], 0, 2
    while True:
        while data[at] == 0xFF and data[at + 1] == 0xFF:
            at += 1
        marker, size = data[at + 1], struct.unpack_from(">H", data, at + 2)[0]
        body, at = data[at + 4 : at + 2 + size], at + 2 + size
        if marker == 0xDB:
            while body:
                wide = body[0] >> 4
                quant[body[0] & 15] = np.frombuffer(body[1 : 65 + 64 * wide], ">u2" if wide else np.uint8).astype(np.int64)
                body = body[65 + 64 * wide :]
        elif marker in (0xC0, 0xC1):
            height, width, n = struct.unpack_from(">HHB", body, 1)
            parts = [{"id": body[6 + 3 * i], "h": body[7 + 3 * i] >> 4, "v": body[7 + 3 * i] & 15, "q": body[8 + 3 * i]} for i in range(n)]
        elif marker in (0xC2, 0xC3, *range(0xC5, 0xC8), *range(0xC9, 0xCC), *range(0xCD, 0xD0)):
            raise ValueError("not a baseline JPEG")
        elif marker == 0xC4:
            while body:
                n = sum(body[1:17])
                huff[body[0]] = _standard(list(body[1:17]), body[17 : 17 + n])
                body = body[17 + n :]
        elif marker == 0xDD:
            restart = struct.unpack(">H", body)[0]
        elif marker == 0xDA:
            for i in range(body[0]):
                part = next(p for p in parts if p["id"] == body[1 + 2 * i])
                part["dc"], part["ac"] = huff[body[2 + 2 * i] >> 4], huff[16 | body[2 + 2 * i] & 15]
            break
    hmax, vmax = max(p["h"] for p in parts), max(p["v"] for p in parts)
    across, down = -(-width // (8 * hmax)), -(-height // (8 * vmax))
    blocks = np.zeros((down * parts[0]["v"], across * parts[0]["h"], 64), np.int64)
    bits, used = 0, 0

    def need(n: int) -> None:
        nonlocal bits, used, at
        while used < n:
            byte = 0
            if at < len(data):
                byte = data[at]
                if byte == 0xFF:
                    if data[at + 1] == 0:
                        at += 2
                    else:
                        byte = 0  # a marker: zeros from here on
                else:
                    at += 1
            bits, used = bits << 8 | byte, used + 8

    def take(n: int) -> int:
        nonlocal bits, used
        if not n:
            return 0
        need(n)
        used -= n
        out = bits >> used
        bits &= (1 << used) - 1
        return out

    def symbol(table: dict) -> int:
        code = 0
        for length in range(1, 17):
            code = code << 1 | take(1)
            if (length, code) in table:
                return table[(length, code)]
        raise ValueError("a broken JPEG")

    def value(n: int) -> int:
        v = take(n)
        return v if not n or v >> (n - 1) else v - (1 << n) + 1

    last = [0] * len(parts)
    for unit in range(across * down):
        if restart and unit and unit % restart == 0:
            bits, used, last = 0, 0, [0] * len(parts)
            while not (data[at] == 0xFF and 0xD0 <= data[at + 1] <= 0xD7):
                at += 1
            at += 2
        for i, part in enumerate(parts):
            for v in range(part["v"]):
                for h in range(part["h"]):
                    block = [0] * 64
                    last[i] += value(symbol(part["dc"]))
                    block[0], k = last[i], 1
                    while k < 64:
                        run, size = divmod(symbol(part["ac"]), 16)
                        if not size:
                            if run != 15:
                                break
                            k += 16
                            continue
                        k += run
                        block[k], k = value(size), k + 1
                    if i == 0:
                        blocks[unit // across * part["v"] + v, unit % across * part["h"] + h] = block
    rows, cols, _ = blocks.shape
    return _pixels(blocks.reshape(-1, 64), quant[parts[0]["q"]]).reshape(rows, cols, 8, 8).transpose(0, 2, 1, 3).reshape(rows * 8, cols * 8)


def histograms(luma: np.ndarray) -> np.ndarray:
    """Counts of pixels per frame and brightness bin."""
    n = len(luma)
    at = (luma >> 4).astype(np.int64) + np.arange(n, dtype=np.int64)[:, None] * BINS
    return np.bincount(at.reshape(-1), minlength=n * BINS).reshape(n, BINS)


def shots(counts: np.ndarray) -> list[tuple[int, int]]:
    """(first frame, frames) of the shots. A cut lies where the histogram difference to the frame before is over FACTOR times the mean of its
    neighbours' plus FLOOR and no smaller than the next ones. Whole numbers throughout."""
    n = len(counts)
    if n == 0:
        return []
    d = np.concatenate([[0], np.abs(np.diff(counts, axis=0)).sum(axis=1)])
    total = np.concatenate([[0], np.cumsum(d)])
    i = np.arange(n)
    lo, hi = np.maximum(i - NEIGHBOURS, 1), np.minimum(i + NEIGHBOURS + 1, n)
    others, near = hi - lo - 1, total[hi] - total[lo] - d
    before, after = np.concatenate([[0], d[:-1]]), np.concatenate([d[1:], [0]])
    cut = (d * np.maximum(others, 1) > FACTOR * near + FLOOR * np.maximum(others, 1)) & (d >= before) & (d >= after) & (i > 0)
    begins = np.concatenate([[0], i[cut]])
    return list(zip(begins.tolist(), np.diff(np.append(begins, n)).tolist(), strict=True))
