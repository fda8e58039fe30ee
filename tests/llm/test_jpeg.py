"""The reader against progressive files of a small encoder of the tests' own: codes of many lengths, end-of-band runs, restarts, any sampling."""

import numpy as np
import pytest

from intervalcube.llm import media

#: Lengths of codes by symbol: few short ones, all others long.
AC_LENGTHS = {0x00: 2, 0x01: 2, 0x02: 3, 0x11: 4} | {s: 11 for s in range(256) if s not in (0x00, 0x01, 0x02, 0x11)}
DC_LENGTHS = {0: 2} | {s: s + 1 for s in range(1, 12)}


def codes_of(lengths):
    out, code, last = {}, 0, 0
    for symbol in sorted(lengths, key=lambda s: (lengths[s], s)):
        code <<= lengths[symbol] - last
        last = lengths[symbol]
        out[symbol] = format(code, f"0{last}b")
        code += 1
    return out


AC, DC = codes_of(AC_LENGTHS), codes_of(DC_LENGTHS)


def segment(marker, body):
    return bytes([0xFF, marker]) + (len(body) + 2).to_bytes(2, "big") + bytes(body)


def huffman_table(kind, lengths):
    order = sorted(lengths, key=lambda s: (lengths[s], s))
    return segment(0xC4, bytes([kind]) + bytes(sum(v == n for v in lengths.values()) for n in range(1, 17)) + bytes(order))


def signed(value):
    size = abs(value).bit_length()
    return size, format(value if value > 0 else value + (1 << size) - 1, f"0{size}b") if size else ""


def closed(bits):
    bits += "1" * (-len(bits) % 8)
    return bytes(int(bits[i : i + 8], 2) for i in range(0, len(bits), 8)).replace(b"\xff", b"\xff\x00")


def band(blocks, low, high, before, after):
    """Bits of one restart interval of an AC scan over blocks of one component."""
    out, waiting, late = [], 0, ""

    def end_of_band():
        nonlocal waiting, late
        if waiting:
            n = waiting.bit_length() - 1
            out.append(AC[n << 4] + (format(waiting - (1 << n), f"0{n}b") if n else "") + late)
        waiting, late = 0, ""

    for block in blocks:
        size = {k: abs(int(block[k])) >> after for k in range(low, high + 1)}
        new = [k for k, a in size.items() if (a == 1 if before else a)]
        zeros, buffered = 0, ""
        for k, a in size.items():
            if not a:
                zeros += 1
                continue
            while zeros > 15 and new and k <= new[-1]:
                end_of_band()
                out.append(AC[0xF0] + buffered)
                zeros, buffered = zeros - 16, ""
            if before and a > 1:
                buffered += str(a & 1)
                continue
            end_of_band()
            if before:
                out.append(AC[zeros << 4 | 1] + ("1" if block[k] > 0 else "0") + buffered)
            else:
                n, extra = signed(a if block[k] > 0 else -a)
                out.append(AC[zeros << 4 | n] + extra)
            zeros, buffered = 0, ""
        if zeros or buffered:
            waiting, late = waiting + 1, late + buffered
            if waiting == 32767:
                end_of_band()
    end_of_band()
    return "".join(out)


def encode(width, height, sampling, every, seed):
    """(file, coefficients by component as (rows, columns, 64) in zigzag order, how many rows and columns lie in the picture)."""
    rng = np.random.default_rng(seed)
    most = max(h for h, _ in sampling), max(v for _, v in sampling)
    grid = -(-width // (8 * most[0])), -(-height // (8 * most[1]))
    coef, used = [], []
    for h, v in sampling:
        c = np.zeros((grid[1] * v, grid[0] * h, 64), int)
        c[..., 0] = rng.integers(-400, 400, c.shape[:2])
        inside = -(-(-(-height * v // most[1])) // 8), -(-(-(-width * h // most[0])) // 8)
        ac = rng.integers(-40, 41, (*inside, 63)) * (rng.random((*inside, 63)) < rng.choice([0, 0.02, 0.3, 0.9], (*inside, 1)))
        c[: inside[0], : inside[1], 1:] = ac
        coef.append(c)
        used.append(inside)
    frame = bytes([8]) + height.to_bytes(2, "big") + width.to_bytes(2, "big") + bytes([len(sampling)]) + b"".join(bytes([i + 1, h << 4 | v, 0]) for i, (h, v) in enumerate(sampling))
    out = b"\xff\xd8" + segment(0xDB, bytes([0]) + bytes([3] * 64)) + segment(0xC2, frame) + huffman_table(0x00, DC_LENGTHS) + huffman_table(0x10, AC_LENGTHS)
    out += segment(0xDD, every.to_bytes(2, "big"))

    def scan(components, low, high, before, after, intervals):
        head = bytes([len(components)]) + b"".join(bytes([c + 1, 0]) for c in components) + bytes([low, high, before << 4 | after])
        return segment(0xDA, head) + b"".join((bytes([0xFF, 0xD0 + (i - 1) % 8]) if i else b"") + closed(x) for i, x in enumerate(intervals))

    def cut(units):
        return [units[i : i + every] for i in range(0, len(units), every)] if every else [units]

    mcus = [[(c, y * v + j, x * h + i) for c, (h, v) in enumerate(sampling) for j in range(v) for i in range(h)] for y in range(grid[1]) for x in range(grid[0])]
    if len(sampling) == 1:
        mcus = [[(0, y, x)] for y in range(used[0][0]) for x in range(used[0][1])]

    def dc_first(part):
        last, bits = [0] * len(sampling), ""
        for mcu in part:
            for c, y, x in mcu:
                now = int(coef[c][y, x, 0]) >> 1
                n, extra = signed(now - last[c])
                bits, last[c] = bits + DC[n] + extra, now
        return bits

    def ac(c, low, high, before, after):
        units = [coef[c][y, x] for y in range(used[c][0]) for x in range(used[c][1])]
        return scan([c], low, high, before, after, [band(part, low, high, before, after) for part in cut(units)])

    every_part = range(len(sampling))
    out += scan(every_part, 0, 0, 0, 1, [dc_first(part) for part in cut(mcus)])
    for c in every_part:
        out += ac(c, 1, 5, 0, 2) + ac(c, 6, 63, 0, 2)
    for c in every_part:
        out += ac(c, 1, 63, 2, 1)
    out += scan(every_part, 0, 0, 1, 0, ["".join(str(int(coef[c][y, x, 0]) & 1) for mcu in part for c, y, x in mcu) for part in cut(mcus)])
    for c in every_part:
        out += ac(c, 1, 63, 1, 0)
    return out + b"\xff\xd9", coef, used


CASES = {"444": ([(1, 1)] * 3, 0), "420": ([(2, 2), (1, 1), (1, 1)], 0), "422_restarts": ([(2, 1), (1, 1), (1, 1)], 3), "grey": ([(1, 1)], 0), "411_restarts": ([(4, 1), (1, 1), (1, 1)], 1)}


@pytest.mark.parametrize("name", CASES)
@pytest.mark.parametrize("size", [(61, 45), (8, 8), (130, 17)])
def test_reads_files_of_another_encoder(name, size):
    sampling, every = CASES[name]
    data, coef, used = encode(*size, sampling, every, seed=len(name) + size[0])
    read = media.Reader(data)
    for c, (want, inside) in enumerate(zip(coef, used, strict=True)):
        part = read.parts[c + 1]
        got = part.coef.reshape(part.tall, part.wide, 64)
        assert (got[: inside[0], : inside[1]] == want[: inside[0], : inside[1]]).all()
    assert read.rgb().shape == (size[1], size[0], 3)


def test_samples_are_the_inverse_transform():
    data, coef, _ = encode(16, 8, [(1, 1)], 0, seed=5)
    block = np.zeros((8, 8))
    walk = sorted(((u, v) for u in range(8) for v in range(8)), key=lambda p: (sum(p), p[0] if sum(p) % 2 else p[1]))
    for k, (u, v) in enumerate(walk):
        block[u, v] = coef[0][0, 1, k] * 3
    half = lambda n: np.sqrt(0.5) if n == 0 else 1.0
    want = [[sum(half(u) * half(v) / 4 * block[u, v] * np.cos((2 * y + 1) * u * np.pi / 16) * np.cos((2 * x + 1) * v * np.pi / 16) for u in range(8) for v in range(8)) + 128 for x in range(8)] for y in range(8)]
    assert np.allclose(media.Reader(data).planes()[0][:, 8:], want, atol=0.05)
