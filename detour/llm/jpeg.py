"""Progressive JPEG: a coefficient codec, an image decoder, and lossless payload storage.

The decoder follows the public standard for baseline Huffman and progressive (spectral selection
and successive approximation) streams: every scan adds to arrays of quantised coefficients, which are then
dequantised, inverse-transformed in numpy, upsampled and turned into full-resolution RGB.

Payloads: 64 bytes make one block. A coefficient whose magnitude category is 8 carries one byte as
its extra bits, so a block of 64 such coefficients carries 64 bytes exactly; JPEG never loses
quantised coefficients. Blocks are dealt in turn to Y (four of six), Cb and Cr of a 4:2:0 image,
and written as a DC scan, two AC scans (spectral bands), and the refining scans of the lowest bit
(successive approximation). Scans of that regular shape are coded and read in whole arrays; all
others go through the general decoder.

Null and empty payloads are one block of zeros. Equal payloads give equal streams.
"""

from __future__ import annotations

import functools
import struct

import numpy as np

# Fixed values of the standard: zigzag order of an 8x8 block
ZIGZAG = np.array([
    0, 1, 8, 16, 9, 2, 3, 10, 17, 24, 32, 25, 18, 11, 4, 5, 12, 19, 26, 33, 40, 48, 41, 34, 27, 20, 13, 6, 7, 14, 21, 28,
    35, 42, 49, 56, 57, 50, 43, 36, 29, 22, 15, 23, 30, 37, 44, 51, 58, 59, 52, 45, 38, 31, 39, 46, 53, 60, 61, 54, 47, 55, 62, 63,
])
BAND_SPLIT = 6
MAX_ROW_MCUS = 256


def _basis() -> np.ndarray:
    x, u = np.meshgrid(np.arange(8), np.arange(8), indexing="ij")
    c = np.where(u == 0, np.sqrt(0.125), 0.5) * np.cos((2 * x + 1) * u * np.pi / 16)
    return np.kron(c, c).T.astype(np.float32)  # (64 coefficients, 64 samples)


IDCT = _basis()
#: Blocks of one product: so few that BLAS starts no threads, which cost more than a document's product.
AT_ONCE = 64


def _inverse(coef: np.ndarray) -> np.ndarray:
    """Samples of dequantised blocks."""
    if len(coef) <= AT_ONCE:
        return coef @ IDCT
    out = np.empty_like(coef)
    for k in range(0, len(coef), AT_ONCE):
        np.matmul(coef[k: k + AT_ONCE], IDCT, out=out[k: k + AT_ONCE])
    return out


class Component:
    def __init__(self, ident: int, h: int, v: int, tq: int):
        self.ident, self.h, self.v, self.tq = ident, h, v, tq
        self.blocks_w = self.blocks_h = 0  # as coded, whole MCUs
        self.own_w = self.own_h = 0  # as covered by a scan of its own
        self.coef = np.zeros((0, 64), np.int32)


class Bits:
    """Reads bits of an entropy-coded segment whose stuffing is already gone."""

    def __init__(self, data: bytes):
        self.n = len(data) * 8
        self.value = data + b"\0" * 8
        self.at = 0

    def peek(self, n: int) -> int:
        at = self.at
        word = int.from_bytes(self.value[at >> 3: (at >> 3) + 5], "big")
        return (word >> (40 - (at & 7) - n)) & ((1 << n) - 1)

    def take(self, n: int) -> int:
        if not n:
            return 0
        v = self.peek(n)
        self.at += n
        if self.at > self.n + 64:
            raise ValueError("segment ended early")
        return v


@functools.lru_cache(maxsize=32)
def _huffman(lengths: bytes, symbols: bytes) -> list:
    """A 16-bit lookup: (code length, symbol) for every prefix."""
    table: list = [None] * 65536
    code, k = 0, 0
    for bits in range(1, 17):
        for _ in range(lengths[bits - 1]):
            lo = code << (16 - bits)
            table[lo: lo + (1 << (16 - bits))] = [(bits, symbols[k])] * (1 << (16 - bits))
            code += 1
            k += 1
        code <<= 1
    return table


def _symbol(bits: Bits, table: list) -> int:
    hit = table[bits.peek(16)]
    if hit is None:
        raise ValueError("bad code")
    bits.at += hit[0]
    return hit[1]


#: Values of seven extra bits
_SEVEN = np.array([v if v >= 64 else v - 127 for v in range(128)], np.int32)


def _extend(v: int, n: int) -> int:
    return v if not n or v >> (n - 1) else v - (1 << n) + 1


class Decoder:
    def __init__(self, data: bytes):
        self.data = data
        self.quant: dict[int, np.ndarray] = {}
        self.tables: dict[tuple[int, int], tuple[bytes, bytes, list | None]] = {}
        self.components: list[Component] = []
        self.restart = 0
        self.width = self.height = 0
        self.comments: list[bytes] = []
        self.progressive = False
        self._parse()

    def _parse(self) -> None:
        data, at = self.data, 2
        if data[:2] != b"\xff\xd8":
            raise ValueError("not a JPEG stream")
        while at < len(data):
            if data[at] != 0xFF:
                raise ValueError("marker expected")
            while data[at + 1] == 0xFF:
                at += 1
            m = data[at + 1]
            if m == 0xD9:
                return
            size = struct.unpack(">H", data[at + 2: at + 4])[0]
            body = data[at + 4: at + 2 + size]
            at += 2 + size
            if m == 0xDB:
                while body:
                    wide = body[0] >> 4
                    n = 128 if wide else 64
                    self.quant[body[0] & 15] = np.frombuffer(body[1: 1 + n], ">u2" if wide else np.uint8).astype(np.int32)
                    body = body[1 + n:]
            elif m == 0xC4:
                while body:
                    n = sum(body[1:17])
                    self.tables[body[0] >> 4, body[0] & 15] = (body[1:17], body[17: 17 + n], None)
                    body = body[17 + n:]
            elif m in (0xC0, 0xC1, 0xC2):
                self._frame(body, m == 0xC2)
            elif 0xC3 <= m <= 0xCF and m not in (0xC4, 0xC8, 0xCC):
                raise ValueError("unsupported frame")
            elif m == 0xDD:
                self.restart = struct.unpack(">H", body)[0]
            elif m == 0xFE:
                self.comments.append(body)
            elif m == 0xDA:
                at = self._scan(body, at)

    def _frame(self, body: bytes, progressive: bool) -> None:
        self.progressive = progressive
        self.height, self.width, n = struct.unpack(">HHB", body[1:6])
        self.components = [Component(body[6 + 3 * k], body[7 + 3 * k] >> 4, body[7 + 3 * k] & 15, body[8 + 3 * k]) for k in range(n)]
        if not (n and self.width and self.height and all(c.h and c.v for c in self.components)):
            raise ValueError("an image needs a size and components")
        self.hmax, self.vmax = max(c.h for c in self.components), max(c.v for c in self.components)
        self.mcus_w, self.mcus_h = -(-self.width // (8 * self.hmax)), -(-self.height // (8 * self.vmax))
        for c in self.components:
            c.blocks_w, c.blocks_h = self.mcus_w * c.h, self.mcus_h * c.v
            c.own_w = -(-(-(-self.width * c.h // self.hmax)) // 8)
            c.own_h = -(-(-(-self.height * c.v // self.vmax)) // 8)
        # every block takes a bit of some DC scan at least, so a header can't ask for more than its stream pays for
        if sum(c.blocks_w * c.blocks_h for c in self.components) > 8 * len(self.data):
            raise ValueError("more blocks than the stream can hold")
        for c in self.components:
            c.coef = np.zeros((c.blocks_w * c.blocks_h, 64), np.int32)

    def _table(self, kind: int, ident: int) -> list:
        lengths, symbols, table = self.tables[kind, ident]
        if table is None:
            table = _huffman(lengths, symbols)
            self.tables[kind, ident] = (lengths, symbols, table)
        return table

    def _scan(self, body: bytes, at: int) -> int:
        n = body[0]
        parts = [(next(c for c in self.components if c.ident == body[1 + 2 * k]), body[2 + 2 * k] >> 4, body[2 + 2 * k] & 15) for k in range(n)]
        ss, se, ah, al = body[1 + 2 * n], body[2 + 2 * n], body[3 + 2 * n] >> 4, body[3 + 2 * n] & 15
        data, start, pieces = self.data, at, []
        while True:
            at = data.index(b"\xff", at)
            m = data[at + 1]
            if m == 0:
                at += 2
            elif 0xD0 <= m <= 0xD7:
                pieces.append(data[start:at])
                at += 2
                start = at
            elif m == 0xFF:
                at += 1
            else:
                pieces.append(data[start:at])
                break
        pieces = [p.replace(b"\xff\x00", b"\xff") for p in pieces]
        if not self._regular(parts, pieces, ss, se, ah, al):
            self._general(parts, pieces, ss, se, ah, al)
        return at

    def _regular(self, parts, pieces, ss, se, ah, al) -> bool:
        """AC scans in which each coefficient is one byte, and refinements of full blocks, in whole arrays."""
        if len(parts) != 1 or len(pieces) != 1:
            return False
        c, _, ta = parts[0]
        n = c.own_w * c.own_h
        if (c.own_w, c.own_h) != (c.blocks_w, c.blocks_h) or not n:
            return False
        raw = np.frombuffer(pieces[0], np.uint8)
        order = ZIGZAG[ss: se + 1]
        if ss and not ah:
            lengths, symbols, _ = self.tables[1, ta]
            # one code of one bit for (no zeros, category 7): byte = 0 and seven extra bits
            if symbols != b"\x07" or lengths[0] != 1 or len(raw) != n * len(order) or (raw >> 7).any():
                return False
            c.coef[:, order] = (_SEVEN << al)[raw].reshape(n, -1)
            return True
        if not ss and not ah and not se:
            c.coef[:, 0] = np.cumsum(self._dc_differences(pieces[0], n, self._table(0, parts[0][1]))) << al
            return True
        if ah and not ss:
            bits = np.unpackbits(raw)
            if len(bits) < n:
                return False
            c.coef[:, 0] |= bits[:n].astype(np.int32) << al
            return True
        if ah:
            lengths, symbols, _ = self.tables[1, ta]
            old = c.coef[:, order]
            if not old.all() or list(symbols) != [e << 4 for e in range(15)] or lengths[3] != 15:
                return False
            # runs of blocks: four bits of code, the run's extra bits, then one bit per coefficient
            bits, at, done = np.unpackbits(raw), 0, 0
            width = len(order)
            got = np.empty((n, width), np.int32)
            while done < n:
                head = int.from_bytes(pieces[0][at >> 3: (at >> 3) + 4].ljust(4, b"\0"), "big") << (at & 7) & 0xFFFFFFFF
                e = head >> 28
                run = (1 << e) + (head >> (28 - e) & ((1 << e) - 1))
                at += 4 + e
                run = min(run, n - done)
                got[done: done + run] = bits[at: at + run * width].reshape(run, width)
                at += run * width
                done += run
            c.coef[:, order] = old + np.where(old > 0, got, -got) * (1 << al)
            return True
        return False

    @staticmethod
    def _dc_differences(piece: bytes, n: int, table: list) -> list[int]:
        """All differences of a DC scan of one component."""
        out, at, take = [], 0, int.from_bytes
        padded = piece + b"\0" * 8
        for _ in range(n):
            word = take(padded[at >> 3: (at >> 3) + 6], "big") >> (8 - (at & 7))
            hit = table[(word >> 24) & 65535]
            if hit is None:
                raise ValueError("bad code")
            size, s = hit
            v = (word >> (40 - size - s)) & ((1 << s) - 1)
            out.append(v if not s or v >> (s - 1) else v - (1 << s) + 1)
            at += size + s
        if at > len(piece) * 8:
            raise ValueError("segment ended early")
        return out

    def _general(self, parts, pieces, ss, se, ah, al) -> None:
        single = len(parts) == 1
        if single:
            c = parts[0][0]
            units = c.own_w * c.own_h
        else:
            units = self.mcus_w * self.mcus_h
        step = self.restart or units
        for k, piece in enumerate(pieces):
            bits = Bits(piece)
            pred = {id(p[0]): 0 for p in parts}
            state = [0]
            for u in range(k * step, min(units, (k + 1) * step)):
                for c, td, ta in parts:
                    if single:
                        where = [(u // c.own_w) * c.blocks_w + u % c.own_w]
                    else:
                        y, x = divmod(u, self.mcus_w)
                        where = [(y * c.v + j) * c.blocks_w + x * c.h + i for j in range(c.v) for i in range(c.h)]
                    for b in where:
                        self._block(bits, c, b, td, ta, ss, se, ah, al, pred, state)

    def _block(self, bits, c, b, td, ta, ss, se, ah, al, pred, state) -> None:
        coef = c.coef[b]
        if ss == 0:
            if ah:
                coef[0] |= bits.take(1) << al
            else:
                n = _symbol(bits, self._table(0, td))
                pred[id(c)] += _extend(bits.take(n), n)
                coef[0] = pred[id(c)] << al
            if self.progressive:
                return
            ss = 1
        k, table = ss, self._table(1, ta)
        if not ah:
            if state[0]:
                state[0] -= 1
                return
            while k <= se:
                rs = _symbol(bits, table)
                r, s = rs >> 4, rs & 15
                if s:
                    k += r
                    coef[ZIGZAG[k]] = _extend(bits.take(s), s) * (1 << al)
                    k += 1
                elif r == 15:
                    k += 16
                else:
                    if self.progressive:
                        state[0] = (1 << r) - 1 + bits.take(r)
                    return
            return
        plus = 1 << al

        def refine(at: int) -> None:
            if bits.take(1):
                coef[at] += plus if coef[at] > 0 else -plus

        if not state[0]:
            while k <= se:
                rs = _symbol(bits, table)
                r, s = rs >> 4, rs & 15
                new = 0
                if s:
                    new = plus if bits.take(1) else -plus
                elif r < 15:
                    state[0] = (1 << r) + bits.take(r)
                    break
                while k <= se:
                    at = ZIGZAG[k]
                    if coef[at]:
                        refine(at)
                    else:
                        if not r:
                            if new:
                                coef[at] = new
                            k += 1
                            break
                        r -= 1
                    k += 1
        if state[0]:
            while k <= se:
                at = ZIGZAG[k]
                if coef[at]:
                    refine(at)
                k += 1
            state[0] -= 1

    def planes(self) -> list[np.ndarray]:
        """Samples of each component, inverse-transformed, at its own resolution."""
        out = []
        for c in self.components:
            q = np.ones(64, np.float32)
            q[ZIGZAG] = self.quant[c.tq]
            s = _inverse(c.coef.astype(np.float32) * q) + 128
            s = s.reshape(c.blocks_h, c.blocks_w, 8, 8).swapaxes(1, 2).reshape(c.blocks_h * 8, c.blocks_w * 8)
            out.append(np.clip(np.rint(s), 0, 255).astype(np.uint8))
        return out

    def rgb(self) -> np.ndarray:
        """(height, width, 3) uint8; chroma is repeated up to full resolution."""
        full = []
        for c, p in zip(self.components, self.planes()):
            tall, wide = self.vmax // c.v, self.hmax // c.h
            up = p if tall == wide == 1 else np.repeat(np.repeat(p, tall, 0), wide, 1)
            full.append(up[: self.height, : self.width].astype(np.float32))
        if len(full) == 1:
            return np.repeat(full[0].astype(np.uint8)[:, :, None], 3, 2)
        y, cb, cr = full[0], full[1] - 128, full[2] - 128
        rgb = np.stack([y + 1.402 * cr, y - 0.344136 * cb - 0.714136 * cr, y + 1.772 * cb], 2)
        return np.clip(np.rint(rgb), 0, 255).astype(np.uint8)


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _stuffed(bits: np.ndarray) -> bytes:
    pad = -len(bits) % 8
    return np.packbits(np.concatenate([bits, np.ones(pad, np.uint8)])).tobytes().replace(b"\xff", b"\xff\x00")


# Categories 0 to 11 of DC differences, each in a code of four bits; EOB runs likewise
_DC_TABLE = bytes([0, 0, 0, 12] + [0] * 12), bytes(range(12))
_BYTE_TABLE = bytes([1] + [0] * 15), b"\x07"
_RUN_TABLE = bytes([0, 0, 0, 15] + [0] * 12), bytes(e << 4 for e in range(15))


def _dc_code(d: int) -> str:
    """Bits of a DC difference: four bits of category, then the category's extra bits."""
    size = abs(d).bit_length()
    return f"{size:04b}" + (f"{d if d > 0 else d + (1 << size) - 1:0{size}b}" if size else "")


# Differences of two values of eight bits
_DC_CODES = {d: _dc_code(d) for d in range(-255, 256)}


def _dc_scan(values: list[int]) -> bytes:
    """The stuffed bits of a DC scan, padded with ones."""
    bits = "".join([_DC_CODES[b - a] for a, b in zip([0, *values], values)])
    bits += "1" * (-len(bits) % 8)
    return int(bits, 2).to_bytes(len(bits) // 8, "big").replace(b"\xff", b"\xff\x00")


def _run_bits(low: np.ndarray) -> np.ndarray:
    """Refinement bits of full blocks, as end-of-block runs that cover them all."""
    n, parts, at = len(low), [], 0
    while at < n:
        e = min(14, (n - at).bit_length() - 1)
        run = min(n - at, (1 << (e + 1)) - 1)
        head = (e << e) | (run - (1 << e))
        parts.append(np.array([(head >> k) & 1 for k in range(3 + e, -1, -1)], np.uint8))
        parts.append(low[at: at + run].ravel())
        at += run
    return np.concatenate(parts)


def encode_payload(payload: bytes) -> bytes:
    """A progressive 4:2:0 stream that holds the payload; its length is a positive multiple of 64."""
    if not payload or len(payload) % 64:
        raise ValueError("payloads are a positive multiple of 64 bytes")
    n = len(payload) // 64
    mcus = -(-n // 6)
    across = min(mcus, MAX_ROW_MCUS if mcus <= MAX_ROW_MCUS * 4095 else 4095)
    down = -(-mcus // across)
    blocks = np.zeros((across * down * 6, 64), np.uint8)
    blocks[:n] = np.frombuffer(payload, np.uint8).reshape(n, 64)
    by_mcu = blocks.reshape(down, across, 6, 64)
    luma = by_mcu[:, :, :4].reshape(down, across, 2, 2, 64).transpose(0, 2, 1, 3, 4).reshape(-1, 64)
    comps = [luma, by_mcu[:, :, 4].reshape(-1, 64), by_mcu[:, :, 5].reshape(-1, 64)]
    quant = bytes([1]) * 64
    out = [b"\xff\xd8", _segment(0xFE, b"n%d" % len(payload)), _segment(0xDB, b"\x00" + quant)]
    frame = struct.pack(">BHHB", 8, down * 16, across * 16, 3) + bytes([1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0])
    out.append(_segment(0xC2, frame))
    out.append(_segment(0xC4, b"\x00" + _DC_TABLE[0] + _DC_TABLE[1] + b"\x10" + _BYTE_TABLE[0] + _BYTE_TABLE[1] + b"\x11" + _RUN_TABLE[0] + _RUN_TABLE[1]))
    coefs = []
    for k, raw in enumerate(comps):
        wide = raw.astype(np.int32)
        coef = np.where(wide >= 128, wide, wide - 255)
        coefs.append(coef)
        out.append(_segment(0xDA, bytes([1, k + 1, 0, 0, 0, 0x01])) + _dc_scan((coef[:, 0] >> 1).tolist()))
        # AC values drop their lowest bit towards zero; seven bits of category 7 are left
        mag = np.abs(coef) >> 1
        seven = np.where(coef > 0, mag, 127 - mag).astype(np.uint8)
        for lo, hi in ((1, BAND_SPLIT), (BAND_SPLIT + 1, 63)):
            out.append(_segment(0xDA, bytes([1, k + 1, 0, lo, hi, 0x01])) + seven[:, lo: hi + 1].tobytes())
    for k, coef in enumerate(coefs):
        out.append(_segment(0xDA, bytes([1, k + 1, 0, 0, 0, 0x10])) + _stuffed((coef[:, 0] & 1).astype(np.uint8)))
        low = (np.abs(coef) & 1).astype(np.uint8)
        for lo, hi in ((1, BAND_SPLIT), (BAND_SPLIT + 1, 63)):
            out.append(_segment(0xDA, bytes([1, k + 1, 1, lo, hi, 0x10])) + _stuffed(_run_bits(low[:, lo: hi + 1])))
    return b"".join([*out, b"\xff\xd9"])


def payload_of(d: Decoder) -> bytes:
    """The payload that ``encode_payload`` stored, from a decoder's coefficients."""
    size = int(next(c for c in d.comments if c[:1] == b"n")[1:])
    parts = []
    for c in d.components:
        v = c.coef[:, ZIGZAG]
        parts.append(np.where(v > 0, v, v + 255).astype(np.uint8))
    down, across = d.mcus_h, d.mcus_w
    luma = parts[0].reshape(down, 2, across, 2, 64).transpose(0, 2, 1, 3, 4).reshape(down, across, 4, 64)
    blocks = np.concatenate([luma, parts[1].reshape(down, across, 1, 64), parts[2].reshape(down, across, 1, 64)], 2)
    return blocks.reshape(-1, 64).tobytes()[:size]
