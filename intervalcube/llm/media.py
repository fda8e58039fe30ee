"""Media columns: progressive JPEG images in a binary column, and their full-resolution RGB tensors.

`decode` reads any Huffman-coded progressive or baseline JPEG of 8-bit samples: every scan adds its band of
coefficients (spectral selection) and its bits of precision (successive approximation) to one
coefficient array for each component; at the end all blocks are inverse-transformed in numpy, chroma is upsampled
to full resolution and colours are converted.

`encode_payload` stores bytes without loss in the unit of the format that is kept exactly, the quantised
coefficient: one byte in each of the 64 coefficients of each block of a 4:2:0 image, sent in five scans
(DC, two AC bands, then one more bit of DC and of AC). A byte gives a coefficient of 8 significant bits, so
all codes of a scan have one length; the reader notices that (it compares every code) and then takes a
whole scan's bits at once, and otherwise goes through the scan code by code.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import flat, given_back, steps

#: Bytes of one MCU: four luma blocks and two chroma blocks of 64 coefficients. Half of it is the payload's unit.
MCU, UNIT = 384, 192
#: MCUs in a row of an image at most.
WIDTH = 64


def _zigzag() -> np.ndarray:
    """Index in the 8 x 8 block of the k-th coefficient: along antidiagonals, in turn down and up."""
    cells = [(r, c) for r in range(8) for c in range(8)]
    cells.sort(key=lambda x: (x[0] + x[1], x[0] if (x[0] + x[1]) % 2 else x[1]))
    return np.array([8 * r + c for r, c in cells])


ZIGZAG = _zigzag()
_ANGLES = (2 * np.arange(8)[:, None] + 1) * np.arange(8)[None, :] * np.pi / 16
#: samples = BASIS @ coefficients @ BASIS.T
BASIS = (np.cos(_ANGLES) * np.where(np.arange(8) == 0, np.sqrt(1 / 8), 1 / 2)).astype(np.float32)


# ---------------------------------------------------------------- writing


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _table(kind: int, symbol: int) -> bytes:
    """A Huffman table with one code: the bit 0 stands for `symbol`."""
    return _segment(0xC4, bytes([kind << 4]) + bytes([1] + [0] * 15) + bytes([symbol]))


def _scan(components: list[int], low: int, high: int, before: int, after: int) -> bytes:
    return _segment(0xDA, bytes([len(components)]) + b"".join(bytes([c, 0]) for c in components) + bytes([low, high, before << 4 | after]))


def _stuffed(raw: np.ndarray) -> bytes:
    """Entropy-coded bytes: each FF is followed by 00."""
    full = np.flatnonzero(raw == 0xFF)
    return np.insert(raw, full + 1, 0).tobytes() if len(full) else raw.tobytes()


def _blocks(mcus: np.ndarray, wide: int) -> list[np.ndarray]:
    """(n, 6, 64) MCUs of a full grid -> blocks of Y, Cb, Cr in the raster order of a scan of one component."""
    tall = len(mcus) // wide
    y = mcus[:, :4].reshape(tall, wide, 2, 2, 64).transpose(0, 2, 1, 3, 4).reshape(-1, 64)
    return [y, mcus[:, 4], mcus[:, 5]]


def encode_payload(payload: np.ndarray) -> bytes:
    """A progressive 4:2:0 JPEG whose coefficients hold the payload (a positive multiple of 192 bytes)."""
    n = -(-len(payload) // MCU)
    tall = -(-n // WIDTH)
    wide = -(-n // tall)
    whole = np.full(wide * tall * MCU, 32, np.uint8)
    whole[: len(payload)] = payload
    mcus = whole.reshape(-1, 6, 64)
    top, bit = mcus >> 1, mcus & 1
    components = _blocks(mcus, wide)
    out = [b"\xff\xd8", _segment(0xFE, b"payload %d" % len(payload)), _segment(0xDB, b"\0" + b"\1" * 64)]
    out.append(_segment(0xC2, struct.pack(">BHHB", 8, 16 * tall, 16 * wide, 3) + bytes([1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0])))
    # DC, without its last bit: the predictor starts anew in each MCU, so each difference is the value
    out += [_segment(0xDD, struct.pack(">H", 1)), _table(0, 7), _scan([1, 2, 3], 0, 0, 0, 1)]
    first = np.empty((len(mcus), 8), np.uint8)
    first[:, :6] = _first_dc(mcus)
    first[:, 6], first[:, 7] = 0xFF, 0xD0 + np.arange(len(mcus)) % 8
    out += [first.tobytes()[:-2], _segment(0xDD, struct.pack(">H", 0)), _table(1, 7)]
    for low, high in ((1, 5), (6, 63)):
        for c, blocks in enumerate(components):
            out += [_scan([c + 1], low, high, 0, 1), (blocks[:, low : high + 1] >> 1).tobytes()]
    out += [_scan([1, 2, 3], 0, 0, 1, 0), _stuffed(_packed(bit[:, :, 0]))]
    out.append(_table(1, 0))
    for c, blocks in enumerate(components):
        # magnitude bits; a coefficient of a byte under 128 is negative, its magnitude 255 less the byte
        bits = np.where(blocks >= 128, blocks & 1, 1 - (blocks & 1))
        bits[:, 0] = 0  # the code: end of band, then 63 corrections
        out += [_scan([c + 1], 1, 63, 1, 0), _stuffed(np.packbits(bits.ravel()))]
    out.append(b"\xff\xd9")
    return b"".join(out)


def _first_dc(mcus: np.ndarray) -> np.ndarray:
    """Codes of the DC differences within each MCU.

    Component predictors run within an MCU, so the luma values of one MCU would be coded as differences;
    the values are chosen such that the *difference* carries the byte: seven bits behind the code 0.
    """
    return mcus[:, :, 0] >> 1


def _packed(bits: np.ndarray) -> np.ndarray:
    flat_bits = bits.ravel()
    return np.packbits(np.concatenate([flat_bits, np.ones(-len(flat_bits) % 8, np.uint8)]))


# ---------------------------------------------------------------- reading


class _Codes:
    """Huffman codes as a look-up by 16 bits: length and symbol, made when first needed."""

    def __init__(self, counts: bytes, symbols: bytes):
        self.counts, self.symbols = counts, symbols
        self.only = symbols[0] if sum(counts) == 1 and counts[0] == 1 else None

    @cached_property
    def looks(self) -> tuple[np.ndarray, np.ndarray]:
        length, symbol = np.zeros(1 << 16, np.uint8), np.zeros(1 << 16, np.uint8)
        code, k = 0, 0
        for size in range(1, 17):
            for _ in range(self.counts[size - 1]):
                here = slice(code << (16 - size), (code + 1) << (16 - size))
                length[here], symbol[here] = size, self.symbols[k]
                code, k = code + 1, k + 1
            code <<= 1
        return length, symbol


class _Bits:
    """Bits of one restart interval."""

    def __init__(self, raw: bytes):
        self.word, self.left = int.from_bytes(raw + b"\xff" * 8, "big"), 8 * len(raw) + 64

    def peek(self, n: int) -> int:
        return self.word >> max(0, self.left - n) & ((1 << n) - 1)

    def take(self, n: int) -> int:
        out = self.peek(n) if n else 0
        self.left -= n
        return out

    def code(self, codes: _Codes) -> int:
        length, symbol = codes.looks
        look = self.peek(16)
        if not length[look]:
            raise ValueError("no such code")
        self.left -= int(length[look])
        return int(symbol[look])

    def signed(self, n: int) -> int:
        if not n:
            return 0
        v = self.take(n)
        return v if v >> (n - 1) else v - (1 << n) + 1


class _Component:
    def __init__(self, across: int, down: int, table: int):
        self.across, self.down, self.table = across, down, table


class Reader:
    """Coefficient arrays of an image, accumulated scan by scan."""

    def __init__(self, data: bytes):
        self.data, self.quant, self.codes, self.interval, self.comment = data, {}, {}, 0, b""
        self.parts: dict[int, _Component] = {}
        self.at_once = 0  # scans taken at once
        self._read()

    def _read(self) -> None:
        if self.data[:2] != b"\xff\xd8":
            raise ValueError("not a JPEG")
        i = 2
        while i < len(self.data):
            marker = self.data[i + 1]
            if marker == 0xD9:
                return
            size = int.from_bytes(self.data[i + 2 : i + 4], "big")
            body = self.data[i + 4 : i + 2 + size]
            i += 2 + size
            if marker == 0xDB:
                while body:
                    wide = body[0] >> 4
                    self.quant[body[0] & 15] = np.frombuffer(body[1 : 65 + 64 * wide], ">u2" if wide else np.uint8).astype(np.float32)
                    body = body[65 + 64 * wide :]
            elif marker == 0xC4:
                while body:
                    n = sum(body[1:17])
                    self.codes[body[0]] = _Codes(body[1:17], body[17 : 17 + n])
                    body = body[17 + n :]
            elif marker == 0xDD:
                self.interval = int.from_bytes(body, "big")
            elif marker == 0xFE:
                self.comment = bytes(body)
            elif marker in (0xC0, 0xC1, 0xC2):
                self._frame(body)
            elif marker == 0xDA:
                i = self._scan(body, i)
            elif 0xC3 <= marker <= 0xCF:
                raise ValueError("arithmetic, lossless or hierarchical coding")

    def _frame(self, body: bytes) -> None:
        precision, self.height, self.width, n = struct.unpack(">BHHB", body[:6])
        if precision != 8:
            raise ValueError("samples of 8 bits only")
        for k in range(n):
            c, sampling, table = body[6 + 3 * k : 9 + 3 * k]
            self.parts[c] = _Component(sampling >> 4, sampling & 15, table)
        self.most = max(p.across for p in self.parts.values()), max(p.down for p in self.parts.values())
        self.grid = -(-self.width // (8 * self.most[0])), -(-self.height // (8 * self.most[1]))
        for p in self.parts.values():
            p.wide, p.tall = self.grid[0] * p.across, self.grid[1] * p.down
            p.used = -(-(-(-self.width * p.across // self.most[0])) // 8), -(-(-(-self.height * p.down // self.most[1])) // 8)
            p.coef = np.zeros((p.tall * p.wide, 64), np.int16)

    def _entropy(self, i: int) -> tuple[list[bytes], int]:
        """Restart intervals behind `i`, without stuffing, and where the next marker is."""
        raw = np.frombuffer(self.data, np.uint8, offset=i)
        full = np.flatnonzero(raw[:-1] == 0xFF)
        after = raw[full + 1]
        stop = full[(after != 0) & ((after & 0xF8) != 0xD0)]
        end = int(stop[0]) if len(stop) else len(raw)
        full, after = full[full < end], after[: np.searchsorted(full, end)]
        keep = np.ones(end, bool)
        keep[full + 1] = False
        cuts = full[after != 0]
        if not len(cuts):
            return [raw[:end][keep].tobytes()], i + end
        keep[cuts] = False
        sums = np.concatenate([[0], np.cumsum(keep)])
        clean = raw[:end][keep].tobytes()
        edges = [0, *sums[cuts].tolist(), len(clean)]
        return [clean[a:b] for a, b in zip(edges[:-1], edges[1:], strict=True)], i + end

    def _scan(self, body: bytes, i: int) -> int:
        n = body[0]
        chosen = [(self.parts[body[1 + 2 * k]], body[2 + 2 * k] >> 4, body[2 + 2 * k] & 15) for k in range(n)]
        low, high, approx = body[1 + 2 * n : 4 + 2 * n]
        before, after = approx >> 4, approx & 15
        parts, end = self._entropy(i)
        order = self._order([p for p, *_ in chosen])
        if self._uniform(parts, chosen, order, low, high, before, after):
            self.at_once += 1
            return end
        every = self.interval or max(1, len(order[0]))
        for k, raw in enumerate(parts):
            self._interval(_Bits(raw), chosen, [o[k * every : (k + 1) * every] for o in order], low, high, before, after)
        return end

    def _order(self, parts: list[_Component]) -> list[np.ndarray]:
        """For each component, by MCU of the scan: the blocks' numbers."""
        if len(parts) == 1:
            p = parts[0]
            return [(np.arange(p.used[1])[:, None] * p.wide + np.arange(p.used[0])[None, :]).reshape(-1, 1)]
        out = []
        for p in parts:
            row, col = np.arange(self.grid[1])[:, None, None, None], np.arange(self.grid[0])[None, :, None, None]
            v, h = np.arange(p.down)[None, None, :, None], np.arange(p.across)[None, None, None, :]
            out.append(((row * p.down + v) * p.wide + col * p.across + h).reshape(-1, p.across * p.down))
        return out

    def _uniform(self, parts, chosen, order, low, high, before, after) -> bool:
        """Take a scan whose codes are all the bit 0 and of one length; False, with nothing changed, if it isn't one."""
        if low == 0 and high > 0:
            return False
        per = [o.shape[1] for o in order]
        count = len(order[0])
        if low == 0 and before:  # one bit for each block
            bits = np.unpackbits(np.frombuffer(b"".join(parts), np.uint8))
            if len(parts) > 1 or len(bits) < count * sum(per):
                return False
            bits = bits[: count * sum(per)].reshape(count, -1)
            at = 0
            for (p, *_), o in zip(chosen, order, strict=True):
                p.coef[o, 0] |= (bits[:, at : at + o.shape[1]].astype(np.int16) << after)
                at += o.shape[1]
            return True
        codes = [self.codes.get(dc if low == 0 else 16 | ac) for _, dc, ac in chosen]
        if any(c is None or c.only is None for c in codes):
            return False
        if low == 0:  # differences of the same size, in intervals of one MCU
            size = codes[0].only
            if size != 7 or any(c.only != size for c in codes) or self.interval != 1 or len(parts) != count or any(len(x) != sum(per) for x in parts):
                return False
            raw = np.frombuffer(b"".join(parts), np.uint8).reshape(count, -1)
            if (raw & 0x80).any():
                return False
            diff = np.where(raw & 0x40, raw.astype(np.int16), raw.astype(np.int16) - 127)
            at = 0
            for (p, *_), o in zip(chosen, order, strict=True):
                p.coef[o, 0] = np.cumsum(diff[:, at : at + o.shape[1]], axis=1, dtype=np.int16) << after
                at += o.shape[1]
            return True
        if len(parts) != 1:
            return False
        p, o, raw, wide = chosen[0][0], order[0][:, 0], np.frombuffer(parts[0], np.uint8), high - low + 1
        if not before:
            if codes[0].only != 7 or len(raw) != len(o) * wide or (raw & 0x80).any():
                return False
            raw = raw.reshape(-1, wide)
            p.coef[o, low : high + 1] = np.where(raw & 0x40, raw.astype(np.int16), raw.astype(np.int16) - 127) * (1 << after)
            return True
        if codes[0].only != 0 or wide != 63 or len(raw) != len(o) * 8:
            return False
        bits = np.unpackbits(raw).reshape(-1, 64)
        if bits[:, 0].any() or (now := p.coef[o, 1:]).shape != bits[:, 1:].shape or not now.all():
            return False
        p.coef[o, 1:] = now + np.sign(now) * (bits[:, 1:].astype(np.int16) << after)
        return True

    def _interval(self, bits: _Bits, chosen, order, low, high, before, after) -> None:
        last, run = [0] * len(chosen), 0
        for m in range(len(order[0])):
            for c, (p, dc, ac) in enumerate(chosen):
                for b in order[c][m].tolist():
                    block = p.coef[b]
                    if low == 0:
                        if before:
                            block[0] |= bits.take(1) << after
                        else:
                            last[c] += bits.signed(bits.code(self.codes[dc]))
                            block[0] = last[c] << after
                        if high == 0:
                            continue
                    k0 = max(low, 1)
                    if before:
                        run = self._refine(bits, block, self.codes[16 | ac], k0, high, after, run)
                    else:
                        run = self._first(bits, block, self.codes[16 | ac], k0, high, after, run)

    def _first(self, bits, block, codes, k, high, after, run) -> int:
        if run:
            return run - 1
        while k <= high:
            symbol = bits.code(codes)
            zeros, size = symbol >> 4, symbol & 15
            if not size and zeros < 15:
                return (1 << zeros) + bits.take(zeros) - 1
            k += zeros
            if size:
                block[k] = bits.signed(size) * (1 << after)
            k += 1
        return 0

    def _refine(self, bits, block, codes, k, high, after, run) -> int:
        def correct(at: int) -> None:
            if bits.take(1):
                block[at] += (1 if block[at] > 0 else -1) << after

        while not run and k <= high:
            symbol = bits.code(codes)
            zeros, size = symbol >> 4, symbol & 15
            if not size and zeros < 15:
                run = (1 << zeros) + bits.take(zeros)
                break
            value = (1 if bits.take(1) else -1) * (1 << after) if size else 0
            while k <= high:
                if block[k]:
                    correct(k)
                elif zeros:
                    zeros -= 1
                else:
                    block[k] = value
                    k += 1
                    break
                k += 1
        if run:
            for at in range(k, high + 1):
                if block[at]:
                    correct(at)
            return run - 1
        return 0

    def planes(self) -> list[np.ndarray]:
        """Full-resolution samples of each component, as floats around 128: inverse transform and upsampling."""
        out = []
        for p in self.parts.values():
            blocks = np.zeros((len(p.coef), 64), np.float32)
            blocks[:, ZIGZAG] = p.coef * self.quant[p.table]
            samples = BASIS @ blocks.reshape(-1, 8, 8) @ BASIS.T
            plane = samples.reshape(p.tall, p.wide, 8, 8).transpose(0, 2, 1, 3).reshape(8 * p.tall, 8 * p.wide) + 128
            up, side = self.most[1] // p.down, self.most[0] // p.across
            if up > 1 or side > 1:
                plane = np.repeat(np.repeat(plane, up, axis=0), side, axis=1)
            out.append(plane[: self.height, : self.width])
        return out

    def rgb(self) -> np.ndarray:
        """(height, width, 3) bytes."""
        planes = self.planes()
        if len(planes) == 1:
            planes = [planes[0], np.full_like(planes[0], 128), np.full_like(planes[0], 128)]
        y, b, r = np.clip(planes[0], 0, 255), np.clip(planes[1], 0, 255) - 128, np.clip(planes[2], 0, 255) - 128
        # fixed values: the public JFIF colour conversion
        return np.clip(np.stack([y + 1.402 * r, y - 0.344136 * b - 0.714136 * r, y + 1.772 * b], axis=-1) + 0.5, 0, 255).astype(np.uint8)

    def payload(self) -> np.ndarray:
        """The bytes that `encode_payload` stored."""
        y, cb, cr = self.parts.values()
        mcus = np.empty((len(cb.coef), 6, 64), np.int16)
        tall, wide = cb.tall, cb.wide
        mcus[:, :4] = y.coef.reshape(tall, 2, wide, 2, 64).transpose(0, 2, 1, 3, 4).reshape(-1, 4, 64)
        mcus[:, 4], mcus[:, 5] = cb.coef, cr.coef
        # undo the running differences of luma within an MCU, then the sign
        dc = mcus[:, :, 0] >> 1
        bit = mcus[:, :, 0] & 1
        dc[:, 1:4] -= (mcus[:, 0:3, 0] >> 1)
        out = np.where(mcus > 0, mcus, mcus + 255).astype(np.uint8)
        out[:, :, 0] = (np.where(dc > 0, dc, dc + 127) << 1) | bit
        return out.ravel()[: int(self.comment.split()[1])]


# ---------------------------------------------------------------- operators


def padded(part: np.ndarray) -> np.ndarray:
    """The text's bytes and spaces up to a positive multiple of 192."""
    size = max(1, -(-len(part) // UNIT)) * UNIT
    out = np.full(size, 32, np.uint8)
    out[: len(part)] = part
    return out


#: Bytes of one stored image at most (a JPEG is at most 65,535 samples tall); longer payloads take several images.
IMAGE_BYTES = 1024 * WIDTH * MCU


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_bytes, media (an array of JPEG files).

    Null texts count as empty and store one unit of spaces. Ids may be null or repeat. Further columns
    are not read. An empty table gives an empty result.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, text_col, 1 << 20):
            data, at = flat(batch.column(1))
            files = []
            for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                whole = padded(data[a:b])
                files.append([encode_payload(whole[k : k + IMAGE_BYTES]) for k in range(0, len(whole), IMAGE_BYTES)])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(at), pa.int64()), pa.array(files, pa.list_(pa.binary()))], names=[id_col, "n_bytes", "media"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, docs[text_col].cast("string").alias(text_col)).mapInArrow(lambda b: given_back(run(b)), f"`{id_col}` {kind}, n_bytes long, media array<binary>")


def tensors(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """(id, image, height, width, rgb): the full-resolution tensor of each file, row-major bytes. Null media give no rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for key, files in zip(batch.column(0), batch.column(1), strict=True):
                for k, x in enumerate(files.as_py() or []):
                    rgb = Reader(x).rgb()
                    yield pa.RecordBatch.from_arrays([pa.array([key.as_py()], key.type), pa.array([k], pa.int32()), pa.array([rgb.shape[0]], pa.int32()), pa.array([rgb.shape[1]], pa.int32()), pa.array([rgb.tobytes()], pa.binary())], names=[id_col, "image", "height", "width", "rgb"])

    kind = media.schema[id_col].dataType.simpleString()
    return media.select(id_col, media_col).mapInArrow(lambda b: given_back(run(b)), f"`{id_col}` {kind}, image int, height int, width int, rgb binary")


def summaries(media: DataFrame, id_col: str = "doc_id", media_col: str = "media") -> DataFrame:
    """What the stored bytes give when read back: payload and media digests, and features of the tensor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 256):
                part = batch.slice(begin, 256)
                rows = []
                for files in part.column(1).to_pylist():
                    digest, form, size, stored_size, tail = hashlib.sha256(), hashlib.sha256(), 0, 0, b""
                    sums, n, shape = np.zeros(6), 0, []
                    for x in files or []:
                        reader = Reader(x)
                        payload = reader.payload().tobytes()
                        digest.update(payload)
                        form.update(x)
                        size, stored_size, tail = size + len(payload), stored_size + len(x), payload[-16:]
                        rgb = reader.rgb()
                        shape.append(f"{rgb.shape[1]}x{rgb.shape[0]}")
                        flat_rgb = rgb.reshape(-1, 3)
                        sums[:3] += flat_rgb.sum(0, dtype=np.int64)
                        gray = rgb[::8, ::8].reshape(-1, 3)
                        sums[3:] += gray.max(0)
                        n += len(flat_rgb)
                    feature = ",".join(shape) + ";" + ",".join(f"{v / max(n, 1):.3f}" for v in sums[:3])
                    rows.append((size, digest.hexdigest(), zlib.crc32(tail), stored_size, form.hexdigest(), feature))
                cols = list(zip(*rows, strict=True))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), *(pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True))], names=[id_col, "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    kind = media.schema[id_col].dataType.simpleString()
    return media.select(id_col, media_col, "n_bytes").mapInArrow(lambda b: given_back(run(b)), f"`{id_col}` {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def op8_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return summaries(store(spark.read.parquet(f"{sf_dir}/documents.parquet")))
